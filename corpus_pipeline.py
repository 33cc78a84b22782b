"""A training corpus from documents: quality rules, line dedup, near-dedup, decontamination, packing."""

from __future__ import annotations

from collections.abc import Callable
from functools import wraps

from pyspark.sql import DataFrame, SparkSession

from spanjoin.llm.decontaminate import drop_contaminated
from spanjoin.llm.line_dedup import drop_repeated_lines
from spanjoin.llm.packing import sequences
from spanjoin.llm.quality_rules import keep_quality
from spanjoin.llm.simhash import keep_first_of_class
from spanjoin.plans.durable import drop, tables, written

Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
_left: dict[str, set[str]] = {}


def _after(earlier: str | None) -> Callable[[Stage], Stage]:
    """A stage that first deletes the working tables of the one before it, whose result has been written, but for any that ``docs`` still reads."""

    def wrap(stage: Stage) -> Stage:
        @wraps(stage)
        def run_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
            if spent := _left.pop(earlier, None):
                files = "\n".join(docs.inputFiles())
                drop(*(path for path in spent if path.rsplit("/", 1)[-1] not in files))
            before = tables()
            out = stage(spark, docs, sf_dir)
            _left[stage.__name__] = tables() - before
            return out

        return run_stage

    return wrap


@_after(None)
def quality(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that the base rules and the adaptive fences keep."""
    return keep_quality(docs)


@_after("quality")
def line_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """All documents, without the lines that another line stands for."""
    return drop_repeated_lines(docs)


@_after("line_dedup")
def near_dedup(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One document of each near-duplicate class."""
    return keep_first_of_class(docs)


@_after("near_dedup")
def decontamination(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in which no benchmark item is found."""
    return drop_contaminated(docs, spark.read.parquet(f"{sf_dir}/benchmark.parquet"))


@_after("decontamination")
def packing(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """The token ids of all documents left, as pieces of sequences of fixed length."""
    return sequences(docs)


STAGES: list[tuple[str, Stage]] = [
    ("quality_rules", quality),
    ("line_dedup", line_dedup),
    ("simhash_near_dedup", near_dedup),
    ("decontamination", decontamination),
    ("packing", packing),
]

#: SQL expresses neither the sketches, the fingerprints nor the scheduler; tests hold each stage against brute force.
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages over ``documents``; what each returns is written and read by the next."""
    docs, last = spark.read.parquet(f"{sf_dir}/documents.parquet"), None
    for name, stage in STAGES[:-1]:
        docs = written(stage(spark, docs, sf_dir), name)
        if last is not None:
            drop(last)
        last = docs
    return STAGES[-1][1](spark, docs, sf_dir)
