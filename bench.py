"""Headline timings: every join algorithm on every simple workload, prints one JSON line.

``BENCH_SF_DIR`` names the tables, ``BENCH_CPUS`` the cores, ``BENCH_RUNS`` the hot runs (median of 3).  With
``BENCH_REPORT`` a table of times, ratios to the merge, counters and cache counts goes to that file.
"""

from __future__ import annotations

import json
import os
import time
from statistics import median

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from spanjoin.measure import counters
from spanjoin.operators.encode import Index, stored
from spanjoin.operators.engines import ListEngine, choose, coupled, native_two_col
from spanjoin.operators.joins import ALGORITHMS, count_by_prefix, layered_asof
from spanjoin.operators.layouts import layout_cover, layout_packed, layout_two_col
from spanjoin.operators.search import lines_said_by, names_close
from spanjoin.plans.durable import written
from spanjoin.queries import CACHE_STUDY
from spanjoin.workloads import SIMPLE, encoded, rarest_word, table

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
RUNS = int(os.environ.get("BENCH_RUNS", "3"))
#: Same-document pairs above which the equality joins are reported by their count and not run.
PAIR_CAP = 50_000_000
WORKLOADS = ("ws1", "ws2", "ws3", "ws4", "wd1", "wd2", "wd3", "wd4", "wg1", "wg2", "wg3", "wg4", "wg5", "wg6")
CORPORA = ("prose", "trade_nation", "chat")
EQUALITY = ("equi_merge", "equi_hash")
#: Workloads that also run over packed lists and over the narrow index.
STORES = ("ws3", "wd3", "wg1", "wg4")


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench").config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("OFF")
    times: dict[str, float] = {}
    report: list[dict] = []

    def timed(name: str, df) -> float:
        times[name] = round(counters.elapsed_ms(df, RUNS) / 1000, 3)
        return times[name]

    def once(name: str, run):
        began = time.perf_counter()
        out = run()
        times[name] = round(time.perf_counter() - began, 3)
        return out

    built = {}
    for name in CORPORA:
        index = once(f"encode_{name}", lambda n=name: stored(encoded(spark, SF_DIR, n)))
        built[name] = once(f"layout_{name}", lambda x=index: Index(layout_cover(x.elements), layout_cover(x.words)))

    packed = written(layout_packed(built["prose"]), "packed")
    good = table(spark, SF_DIR, "labels").where("quality = 1 AND toxic = 0").select("doc_id")
    for name in WORKLOADS:
        corpus, element, word = ("prose", "sent", rarest_word(built["prose"])) if name == "wd4" else (SIMPLE[name].corpus, SIMPLE[name].element, SIMPLE[name].word)
        outer, inner = built[corpus].element(element).cache(), built[corpus].word(word).cache()
        n_outer, n_inner = outer.count(), inner.count()
        pairs = counters.doc_pairs(outer, inner).first()[0]
        row = {"workload": name, "n_outer": n_outer, "n_inner": n_inner, "doc_pairs": pairs, "chosen": choose(n_outer, n_inner)}
        row |= counters.merge_work(outer, inner, words_outer=n_inner < n_outer, buckets=1).first().asDict()
        for algorithm in ("multi_merge", "layered_asof", "equi_merge", "equi_hash", "seek_loop", "dyadic"):
            if algorithm in EQUALITY and pairs > PAIR_CAP:
                continue
            joined = layered_asof(outer, inner, layers=1) if algorithm == "layered_asof" else ALGORITHMS[algorithm](outer, inner)
            row[algorithm] = timed(f"{name}_{algorithm}", joined)
        row["count_by_prefix"] = timed(f"{name}_count_by_prefix", count_by_prefix(outer, inner))
        if name in STORES:
            row["list_engine"] = timed(f"{name}_list_engine", ListEngine(packed).merge(element, word))
            narrow = [layout_two_col(x) for x in (outer, inner)]
            row["two_col"] = timed(f"{name}_two_col", native_two_col(*narrow, element, word))
        if name in CACHE_STUDY.values():
            row["caches"] = {r["algorithm"]: r.asDict() for r in counters.cache_counts(outer, inner).collect()}
        row["by_merge"] = {k: round(row[k] / row["multi_merge"], 2) for k in ("layered_asof", "equi_merge", "equi_hash", "seek_loop", "dyadic", "count_by_prefix", "list_engine", "two_col") if k in row}
        report.append(row)
        outer.unpersist()
        inner.unpersist()

    runs = []
    for _ in range(RUNS + 1):  # the staging table is a part of the answer, so the whole is timed
        began = time.perf_counter()
        coupled(ListEngine(packed), "sent", "thing", good)[0].write.format("noop").mode("overwrite").save()
        runs.append(time.perf_counter() - began)
    times["ws3_coupled"] = round(median(runs[1:]), 3)
    timed("spoken_line", lines_said_by(built["chat"], "turn", "role", "assistant", "line", "the"))
    prose = built["prose"]
    timed("near_in_element", names_close(prose, prose.elements.where(F.col("depth") == 2), "of", "the", 2))

    if path := os.environ.get("BENCH_REPORT"):
        with open(path, "w", encoding="utf-8") as out:
            for row in report:
                out.write(json.dumps(row) + "\n")
    value = round(sum(times.values()), 3)
    print(json.dumps({"metric": "containment joins and encodings, total of medians", "value": value, "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/"))}))
    spark.stop()


if __name__ == "__main__":
    main()
