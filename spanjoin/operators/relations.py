"""Occurrence relations between postings, as join conditions and as rewritten equality joins."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

KINDS = ("inside", "child", "exact", "near")
ORDERS = ("strict", "weak", "any")
#: Columns of every join result.
RESULT = ("doc_id", "outer_term", "o_start", "o_end", "o_depth", "inner_term", "i_pos", "i_end", "i_depth")


@dataclass(frozen=True)
class Relation:
    """What an outer and an inner posting of one document must satisfy.

    ``inside``: the inner lies strictly between start and end of the outer.  ``child``: and one level
    below.  ``exact``: and fills it.  ``near``: the inner starts at most ``k`` positions after the
    outer (``strict``: 1..k, ``weak``: 0..k) or on either side of it (``any``); for elements the
    distance runs between starts, or with ``gap`` between the nearer ends.
    """

    kind: str = "inside"
    k: int = 1
    order: str = "strict"
    gap: bool = False

    def __post_init__(self):
        if self.kind not in KINDS:
            raise ValueError(f"unknown relation {self.kind!r}; one of {', '.join(KINDS)}")
        if self.kind == "near" and (self.k < 0 or self.order not in ORDERS):
            raise ValueError("near takes k >= 0 and an order of " + ", ".join(ORDERS))

    def reach(self) -> tuple[Column, Column]:
        """Open interval of inner positions that can match an outer row."""
        if self.kind != "near":
            return F.col("o_start"), F.col("o_end")
        last = F.col("o_end") if self.gap else F.col("o_start")
        low = F.col("o_start") - self.k - 1 if self.order == "any" else last - (1 if self.order == "weak" else 0)
        return low, last + self.k + 1

    def residual(self) -> Column:
        """What remains to be tested inside the interval."""
        if self.kind == "child":
            return F.col("i_depth") == F.col("o_depth") + 1
        if self.kind == "exact":
            return (F.col("i_pos") == F.col("o_start") + 1) & (F.col("i_end") == F.col("o_end") - 1)
        if self.kind == "near" and self.order == "any":
            same = (F.col("i_pos") == F.col("o_start")) & (F.col("i_end") == F.col("o_end"))
            return ~same & (F.col("i_pos") + self.k >= F.col("o_start")) & (~same if not self.gap else (F.col("i_end") + self.k >= F.col("o_start")))
        return F.lit(True)

    def condition(self) -> Column:
        """The whole test but for the document; element in element needs the inner's start only."""
        low, high = self.reach()
        return (F.col("i_pos") > low) & (F.col("i_pos") < high) & self.residual()


INSIDE, CHILD, EXACT = Relation("inside"), Relation("child"), Relation("exact")


def near(k: int, order: str = "strict", gap: bool = False) -> Relation:
    return Relation("near", k=k, order=order, gap=gap)


def _spans(postings: DataFrame, names: tuple[str, ...]) -> DataFrame:
    term, start, end, depth = names
    if "pos" in postings.columns:
        return postings.select("doc_id", F.col("term").alias(term), F.col("pos").alias(start), F.col("pos").alias(end), F.col("depth").alias(depth))
    return postings.select("doc_id", F.col("term").alias(term), F.col("start_pos").alias(start), F.col("end_pos").alias(end), F.col("depth").alias(depth))


def as_outer(postings: DataFrame) -> DataFrame:
    """Postings under the names of the outer side; a word starts and ends at its position."""
    return _spans(postings, ("outer_term", "o_start", "o_end", "o_depth"))


def as_inner(postings: DataFrame) -> DataFrame:
    return _spans(postings, ("inner_term", "i_pos", "i_end", "i_depth"))


def exact_join(outer: DataFrame, inner: DataFrame) -> DataFrame:
    """Exact fit as a plain equality join: the one candidate starts right after the outer's start."""
    o = as_outer(outer).withColumn("_at", F.col("o_start") + 1).withColumn("_to", F.col("o_end") - 1)
    i = as_inner(inner).withColumn("_at", F.col("i_pos")).withColumn("_to", F.col("i_end"))
    return o.join(i, ["doc_id", "_at", "_to"]).select(*RESULT)


def phrase(parts: list[DataFrame]) -> DataFrame:
    """Consecutive words, as rows of ``doc_id, pos, end_pos, depth`` of the first to the last word; equality joins only."""
    if not parts:
        raise ValueError("a phrase needs a word")
    found = parts[0].select("doc_id", "pos", F.col("pos").alias("end_pos"), "depth")
    for n, part in enumerate(parts[1:], 1):
        following = part.select("doc_id", (F.col("pos") - n).alias("pos"), F.col("depth").alias("_d"))
        found = found.join(following, ["doc_id", "pos"]).where("_d = depth").select("doc_id", "pos", (F.col("pos") + n).alias("end_pos"), "depth")
    return found


def exact_phrase(outer: DataFrame, parts: list[DataFrame]) -> DataFrame:
    """Elements whose whole content is the given words in order."""
    o = outer.withColumn("pos", F.col("start_pos") + 1)
    return o.join(phrase(parts).drop("depth").withColumnRenamed("end_pos", "_last"), ["doc_id", "pos"]).where("_last = end_pos - 1").drop("pos", "_last")


def near_by_cells(left: DataFrame, right: DataFrame, relation: Relation) -> DataFrame:
    """Distance as an equality join on cells of width k: a partner lies in the row's own cell or a neighbouring one."""
    width = max(relation.k, 1)
    steps = (-1, 0, 1) if relation.order == "any" else (0, 1)
    anchor = F.col("o_end") if relation.gap else F.col("o_start")
    home = F.floor(anchor / width)
    o = as_outer(left).withColumn("_cell", F.explode(F.array(*(home + s for s in steps))))
    if relation.gap and relation.order == "any":
        o = as_outer(left).withColumn("_cell", F.explode(F.sequence(F.floor((F.col("o_start") - relation.k) / width), home + 1)))
    i = as_inner(right).withColumn("_cell", F.floor(F.col("i_pos") / width))
    return o.join(i, ["doc_id", "_cell"]).where(relation.condition()).select(*RESULT)


def root(elements: DataFrame) -> DataFrame:
    return elements.where("depth = 0")


def translate(relation: Relation, outer: str = "element_postings", inner: str = "word_postings") -> str:
    """SQL text of a relation over two posting tables, with parameters ``:outer_term`` and ``:inner_term``."""
    at, until = ("i.pos", "i.pos") if inner == "word_postings" else ("i.start_pos", "i.end_pos")
    first, last = ("o.pos", "o.pos") if outer == "word_postings" else ("o.start_pos", "o.end_pos")
    tests = {
        "inside": [f"{at} BETWEEN {first} + 1 AND {last} - 1"],
        "child": [f"{at} BETWEEN {first} + 1 AND {last} - 1", "i.depth - o.depth = 1"],
        "exact": [f"{at} - {first} = 1", f"{last} - {until} = 1"],
        "near": {"strict": [f"{at} - {first} BETWEEN 1 AND {relation.k}"], "weak": [f"{at} - {first} BETWEEN 0 AND {relation.k}"], "any": [f"abs({at} - {first}) <= {relation.k}", f"{at} <> {first}"]}[relation.order],
    }[relation.kind]
    where = " AND ".join(["o.doc_id = i.doc_id", "o.term = :outer_term", "i.term = :inner_term", *tests])
    return f"SELECT o.doc_id, {first} AS o_start, {last} AS o_end, {at} AS i_pos FROM {outer} AS o INNER JOIN {inner} AS i ON {where}"
