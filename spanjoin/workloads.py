"""The experiment workloads: corpora by name, and element-word queries over them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from spanjoin.measure import counters
from spanjoin.operators import engines
from spanjoin.operators.encode import Index, TradeRows, encode_catalog, encode_chat, encode_events, encode_prose, encode_trade, stored, trade_rows
from spanjoin.operators.layouts import index_stats
from spanjoin.plans.durable import drop, is_kept, shuffles_freed, written
from spanjoin.sources.pages import encode_pages


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _trade(fanin: str) -> Callable[..., Index]:
    return lambda t, rows=None: encode_trade(t("customer"), t("orders"), t("lineitem"), t("part"), t("nation"), fanin, rows)


_CORPORA: dict[str, Callable[..., Index]] = {
    "prose": lambda t: encode_prose(t("documents")),
    "prose_meta": lambda t: encode_prose(t("documents"), meta=True),
    "sections": lambda t: encode_prose(t("documents"), sections=True),
    "chat": lambda t: encode_chat(t("conversations")),
    "pages": lambda t: encode_pages(t("pages")),
    "pages_plain": lambda t: encode_pages(t("pages"), attributes=False),
    "catalog": lambda t: encode_catalog(t("part")),
    "sessions": lambda t: encode_events(t("events")),
    "trade_order": _trade("order"),
    "trade_customer": _trade("customer"),
    "trade_nation": _trade("nation"),
}


_stored: dict[tuple[str, str, str], Index] = {}


def corpus(spark: SparkSession, sf_dir: str, name: str) -> Index:
    """A corpus encoded from the tables of a folder; encoded and written once a session, whatever queries follow."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _stored or not is_kept(_stored[key].flat):
        _stored[key] = stored(encoded(spark, sf_dir, name))
    return _stored[key]


def encoded(spark: SparkSession, sf_dir: str, name: str, trade: TradeRows | None = None) -> Index:
    """The same as a plan from the tables, or from their rows where business documents have them; nothing runs yet."""
    tables = lambda t: table(spark, sf_dir, t)
    return _CORPORA[name](tables, trade) if trade and name.startswith("trade_") else _CORPORA[name](tables)


def listed(index: Index, elements: list[str], words: list[str]) -> DataFrame:
    """``list, doc_id, a, b`` of the named lists alone, numbered as given, elements first; one plan of the corpus where it has one."""
    number = lambda terms, base: F.element_at(F.create_map(*(F.lit(x) for n, t in enumerate(terms, base) for x in (t, n))), F.col("term"))
    if index.flat is not None:
        both = index.flat.select("term", "doc_id", F.col("start_pos").alias("a"), "end_pos")
    else:
        both = index.elements.where(F.col("term").isin(elements)).select("term", "doc_id", F.col("start_pos").alias("a"), "end_pos")
        both = both.unionByName(index.words.where(F.col("term").isin(words)).select("term", "doc_id", F.col("pos").alias("a"), F.lit(None).cast("long").alias("end_pos")))
    word = F.col("end_pos").isNull()
    both = both.where(~word & F.col("term").isin(elements) | word & F.col("term").isin(words))
    which = F.when(word, number(words, len(elements))).otherwise(number(elements, 0))
    return both.select(which.cast("int").alias("list"), "doc_id", "a", F.coalesce("end_pos", "a").alias("b"))


def work(spark: SparkSession, sf_dir: str, workloads: dict[str, Workload]) -> DataFrame:
    """``query, n_outer, n_inner, result_rows, merge_tests`` of workloads, from their lists alone.

    A corpus that is not written yet is encoded for its lists only; business documents of any kind
    share one pass over the tables.  A row for each workload reaches the driver.
    """
    found, shared, trade = [], None, []
    with shuffles_freed(spark):
        for c in dict.fromkeys(w.corpus for w in workloads.values()):
            names, own = zip(*((n, w) for n, w in workloads.items() if w.corpus == c), strict=True)
            index = _stored.get((spark.sparkContext.applicationId, sf_dir, c))
            if index is None or not is_kept(index.flat):
                if c.startswith("trade_") and shared is None:
                    shared = trade_rows(*(table(spark, sf_dir, t) for t in ("customer", "orders", "lineitem", "part")), keep=written)
                    trade = [shared.bought, shared.sold]
                index = encoded(spark, sf_dir, c, shared)
            elements, words = (list(dict.fromkeys(t)) for t in ([w.element for w in own], [w.word for w in own]))
            lists = written(listed(index, elements, words), "lists")
            queries = [(elements.index(w.element), len(elements) + words.index(w.word)) for w in own]
            found += [(names[r["query"]], *r[1:]) for r in counters.work_by_query(lists, queries).collect()]
            drop(lists)
    drop(*trade)
    return spark.createDataFrame(found, "query string, n_outer long, n_inner long, result_rows long, merge_tests long")


_statistics: dict[tuple[str, str, str], DataFrame] = {}


def statistics(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """``index_stats`` of a corpus, written once a session."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _statistics or not is_kept(_statistics[key]):
        _statistics[key] = written(index_stats(corpus(spark, sf_dir, name)), "statistics")
    return _statistics[key]


@dataclass(frozen=True)
class Workload:
    """Element contains word; ``heavy`` where same-document pairs are far more than rows read."""

    corpus: str
    element: str
    word: str
    heavy: bool = False


SIMPLE = {
    "ws1": Workload("prose", "headline", "heed"),
    "ws2": Workload("prose", "sent", "idiot"),
    "ws3": Workload("prose", "sent", "thing"),
    "ws4": Workload("prose", "lead", "apache"),
    "wd1": Workload("prose", "headline", "idiot"),
    "wd2": Workload("prose", "para", "mit"),
    "wd2b": Workload("prose", "headline", "the"),
    "wd3": Workload("prose", "sent", "mit"),
    "wg1": Workload("prose", "document", "thing"),
    "wg2": Workload("trade_nation", "item", "widget", True),
    "wg3": Workload("trade_nation", "item", "r", True),
    "wg4": Workload("prose", "headline", "|"),
    "wg5": Workload("trade_nation", "item", "p7"),
    "wg6": Workload("trade_nation", "item", "brand#6", True),
    "wfan_order": Workload("trade_order", "item", "r"),
    "wfan_customer": Workload("trade_customer", "item", "r"),
}


def contains(spark: SparkSession, sf_dir: str, w: Workload) -> DataFrame:
    """A workload by the algorithm that its lists call for; its elements do not nest in their own kind."""
    x = corpus(spark, sf_dir, w.corpus)
    return engines.contains(statistics(spark, sf_dir, w.corpus), x.elements, x.words, w.element, w.word, layers=1)


def rarest_word(index: Index) -> str | None:
    """Alphabetically first word of five to nine letters that occurs once in the corpus, and inside a ``sent``.

    One row reaches the driver.
    """
    from spanjoin.operators.relations import as_outer

    once = index.words.where(F.col("term").rlike("^[a-z]{5,9}$")).groupBy("term").agg(F.count("*").alias("n"), F.first("doc_id").alias("doc_id"), F.first("pos").alias("pos"), F.first("depth").alias("depth")).where("n = 1")
    points = once.select("term", "doc_id", "pos", "depth")
    sents = as_outer(index.element("sent"))
    inside = points.join(sents, "doc_id").where("pos > o_start AND pos < o_end")
    row = inside.agg(F.min("term").alias("w")).first()
    return row["w"] if row else None


_ZIPF = "doc_id long, kind string, term string, start_pos long, end_pos long, depth int"


def zipf_corpus(spark: SparkSession, docs: int, elements: int = 40, words: int = 160, names: int = 50, vocabulary: int = 2000, word_skew: float = 1.0, element_skew: float = 1.5, depth: int = 6, seed: int = 1) -> Index:
    """Generated documents: random trees, names and words by Zipf's law with the given exponents.

    Each document is made from its number and the seed alone, in parallel over ``spark.range``; equal
    arguments give equal documents.
    """
    import numpy as np
    import pyarrow as pa

    def weights(n: int, skew: float):
        w = 1 / np.arange(1, n + 1) ** skew
        return np.cumsum(w / w.sum())

    def kernel(batches):
        by_name, by_word = weights(names, element_skew), weights(vocabulary, word_skew)
        for batch in batches:
            rows: list[tuple] = []
            for doc in batch.column(0).to_pylist():
                rng = np.random.default_rng((seed, doc))
                parent, level = np.zeros(elements, int), np.zeros(elements, int)
                for n in range(1, elements):
                    parent[n] = rng.choice(np.flatnonzero(level[:n] < depth))
                    level[n] = level[parent[n]] + 1
                children: list[list[int]] = [[] for _ in range(elements)]
                for n in range(1, elements):
                    children[parent[n]].append(n)
                holder = rng.integers(0, elements, words)
                for k, h in enumerate(holder):
                    children[h].append(-1 - k)
                name, word = np.searchsorted(by_name, rng.random(elements)), np.searchsorted(by_word, rng.random(words))
                at, stack = 1, [(0, iter(rng.permutation(children[0]).tolist()), 1)]
                while stack:
                    node, rest, start = stack[-1]
                    child = next(rest, None)
                    at += 1
                    if child is None:
                        stack.pop()
                        rows.append((doc, "element", f"e{name[node]}", start, at, int(level[node])))
                    elif child < 0:
                        rows.append((doc, "word", f"w{word[-1 - child]}", at, at, int(level[node]) + 1))
                    else:
                        stack.append((child, iter(rng.permutation(children[child]).tolist()), at))
            kinds = (pa.int64(), pa.string(), pa.string(), pa.int64(), pa.int64(), pa.int32())
            yield pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], k) for i, k in enumerate(kinds)], names=[x.split()[0] for x in _ZIPF.split(", ")])

    rows = spark.range(docs).mapInArrow(kernel, _ZIPF)
    elements_out = rows.where("kind = 'element'").select("term", "doc_id", "start_pos", "end_pos", "depth")
    return Index(elements_out, rows.where("kind = 'word'").select("term", "doc_id", F.col("start_pos").alias("pos"), "depth"))
