"""Quality rules: fixed base rules, then adaptive fences from mergeable quantile sketches.  JVM only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from spanjoin.plans.durable import written

#: White space between words, as a Java class.
GAP = r"[\x20\x09-\x0D]+"
WINDOW_WORDS = 8
#: Metric to slack: a fence never lies nearer to the upper quartile than this.
FENCES = {"symbol_share": 0.03, "shout_share": 0.15, "dup_line_share": 0.5, "word_length": 3.0}
SPREADS = 6.0
SKETCH_K = 400
#: Rows at which a group's own fence and that of the level above weigh alike; there is no size at which a group changes sides.
EVEN_ROWS = 200
#: Fence rows that may be broadcast; beyond, the join shuffles.
BROADCAST_ROWS = 50_000


def _share(part: Column, whole: Column) -> Column:
    return part / F.greatest(whole, F.lit(1)).cast("double")


def with_cheap_metrics(rows: DataFrame, text: str = "text") -> DataFrame:
    """Add ``_words`` and the counts and ratios that need no word windows; a null text has no words."""
    body = F.coalesce(F.col(text), F.lit(""))
    rows = rows.withColumn("_words", F.array_remove(F.split(body, GAP), "")).withColumn(
        "_lines", F.filter(F.split(body, "\n", -1), lambda line: line.rlike(r"[^\x20\x09-\x0D]"))
    )
    length = F.char_length(body)
    rows = rows.withColumns({
        "n_words": F.size("_words").cast("long"),
        "word_chars": F.char_length(F.array_join("_words", "")).cast("long"),
        "n_symbols": (length - F.char_length(F.regexp_replace(body, r"[#*$%&|<>]", ""))).cast("long"),
        "n_dup_lines": (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long"),
        "_shouts": length - F.char_length(F.regexp_replace(body, r"[A-Z!]", "")),
        "_n_lines": F.size("_lines"),
    })
    return rows.withColumns({
        "symbol_share": _share(F.col("n_symbols"), F.col("word_chars")),
        "shout_share": _share(F.col("_shouts"), F.col("word_chars")),
        "dup_line_share": _share(F.col("n_dup_lines"), F.col("_n_lines")),
        "word_length": _share(F.col("word_chars"), F.col("n_words")),
    }).drop("_lines", "_shouts", "_n_lines")


def with_repeats(rows: DataFrame) -> DataFrame:
    """Add ``n_repeat_words`` and ``base_failed`` from ``_words``, which goes.

    A window is known by the hash of its words; places whose hash comes twice are found by a sort
    inside the row, only for texts that have any, and the words under their windows are counted once.
    """
    last = F.col("n_words") - WINDOW_WORDS + 1
    hashes = F.when(last > 0, F.transform(F.sequence(F.lit(1).cast("long"), last), lambda i: F.xxhash64(F.slice("_words", i.cast("int"), WINDOW_WORDS)))).otherwise(F.array().cast("array<long>"))
    rows = rows.withColumn("_hashes", hashes)
    placed = F.transform("_hashes", lambda h, i: F.struct(h.alias("h"), i.alias("i")))
    rows = rows.withColumn("_sorted", F.when(F.size(F.array_distinct("_hashes")) < F.size("_hashes"), F.sort_array(placed)).otherwise(F.array().cast("array<struct<h:bigint,i:int>>")))
    twice = F.filter("_sorted", lambda s, k: (F.get("_sorted", k - 1)["h"] == s["h"]) | (F.get("_sorted", k + 1)["h"] == s["h"]))
    rows = rows.withColumn("_places", F.sort_array(F.transform(twice, lambda s: s["i"])))
    under = F.transform("_places", lambda p, k: F.least(F.lit(WINDOW_WORDS), F.coalesce(F.get("_places", k + 1) - p, F.lit(WINDOW_WORDS))))
    rows = rows.withColumn("n_repeat_words", F.aggregate(under, F.lit(0).cast("long"), lambda a, x: a + x))
    failed = (F.col("n_words") < 20) | (100 * F.col("n_repeat_words") > 30 * F.col("n_words"))
    return rows.withColumn("base_failed", failed).drop("_hashes", "_sorted", "_places", "_words")


def _fence(sketch: str, slack: float) -> Column:
    """Upper quartile, plus a multiple of the quartiles' distance and the slack; rounded so that a sketch's chance matters little."""
    low, high = (F.kll_sketch_get_quantile_double(F.col(sketch), F.lit(q)) for q in (0.25, 0.75))
    return F.ceil(100 * (high + SPREADS * (high - low) + slack)) / 100


def fences(metrics: DataFrame) -> DataFrame:
    """Return ``lang, source`` and an upper fence for each metric, from one sketch pass and two merges.

    Partial sketches are built where the rows are, so a source with a third of all rows sends as
    little as any.  A group's fence is the mean of its own and its language's, weighted by its rows and
    ``EVEN_ROWS``; a language's is so with that of all.  A null language or source is a group like any other.
    """
    sketches = [F.kll_sketch_agg_double(m, F.lit(SKETCH_K)).alias(m) for m in FENCES]
    groups = written(metrics.groupBy("lang", "source").agg(F.count("*").alias("n"), *sketches), "sketches")
    merged = [F.kll_merge_agg_double(m).alias(m) for m in FENCES]
    by_lang = groups.groupBy("lang").agg(F.sum("n").alias("n"), *merged)
    levels = [F.col("n").alias("_n"), *(_fence(m, s).alias(f"_{m}") for m, s in FENCES.items())]
    overall = groups.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("n"), *merged).where("n > 0").select(*levels).first()
    own = groups.select("lang", "source", *levels).alias("own")
    lang = by_lang.select("lang", *levels).alias("lang")

    def blend(name: str, m: str, above: Column) -> Column:
        n = F.col(f"{name}._n")
        return (n * F.col(f"{name}._{m}") + EVEN_ROWS * above) / (n + EVEN_ROWS)

    pick = [F.round(blend("own", m, blend("lang", m, F.lit(overall[f"_{m}"] if overall else 0.0))), 4).alias(f"_fence_{m}") for m in FENCES]
    joined = own.join(lang, F.col("own.lang").eqNullSafe(F.col("lang.lang")))
    return joined.select(F.col("own.lang").alias("_lang"), F.col("own.source").alias("_source"), *pick)


def with_verdict(metrics: DataFrame, limits: DataFrame) -> DataFrame:
    """Add ``kept``: the base rules hold and no metric is above the fence of its language and source."""
    limits = written(limits, "fences")
    small = limits.count() <= BROADCAST_ROWS
    on = metrics["lang"].eqNullSafe(limits["_lang"]) & metrics["source"].eqNullSafe(limits["_source"])
    joined = metrics.join(F.broadcast(limits) if small else limits, on, "left")
    above = F.lit(False)
    for m in FENCES:
        above = above | F.coalesce(F.col(m) > F.col(f"_fence_{m}"), F.lit(False))
    return joined.withColumn("kept", ~F.col("base_failed") & ~above).drop("_lang", "_source", *(f"_fence_{m}" for m in FENCES))


def judge_quality(docs: DataFrame) -> DataFrame:
    """Return ``doc_id``, the counts, ``base_failed`` and ``kept`` for every row.

    Texts are read once; the metrics are written and both the sketches and the verdicts come from
    them.  Null and empty texts have no words and fail the base rules; a very long text is judged in
    its row, with a hash for each of its words; repeated rows are judged each and alike; other columns
    are not read; an empty table gives an empty result.
    """
    metrics = written(with_repeats(with_cheap_metrics(docs.select("doc_id", "lang", "source", "text"))).drop("text"), "metrics")
    judged = with_verdict(metrics, fences(metrics))
    return judged.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", *FENCES)


def keep_quality(docs: DataFrame) -> DataFrame:
    """The rows of ``docs`` that the rules keep, with their columns, whatever their names.

    Texts are judged once: the rows that the base rules leave are written beside the metrics of all
    rows, and the fences then filter what was written.
    """
    counted = with_repeats(with_cheap_metrics(docs.select(F.struct("*").alias("_row"), "lang", "source", "text")))
    table = written(counted.select(F.when(~F.col("base_failed"), F.col("_row")).alias("_row"), "lang", "source", "base_failed", *FENCES), "metrics")
    kept = with_verdict(table, fences(table)).where("kept")
    return kept.select(*(F.col("_row").getField(c).alias(c) for c in docs.columns))
