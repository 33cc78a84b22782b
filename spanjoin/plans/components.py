"""Connected components of an edge table by alternating star contraction."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from spanjoin.plans.durable import drop, written

#: Neighbours above which a node's edges are spread over several keys, and the most nodes that are.
HUB_EDGES, MAX_HUBS = 4096, 100_000
_SALTS = 64


def _with_least(edges: DataFrame, node: str, least: DataFrame, count: int) -> DataFrame:
    """``edges`` joined with the least neighbour ``m`` of ``node``; the edges of a hub meet it in many tasks.

    A node is a hub above ``HUB_EDGES`` neighbours, or above the number that leaves at most
    ``MAX_HUBS`` hubs among ``count`` edges: so the table of hubs that is broadcast is bounded.
    """
    if count <= HUB_EDGES:
        return edges.join(least.select(node, "m"), node)
    bound = max(HUB_EDGES, 2 * count // MAX_HUBS)
    hubs = least.where(F.col("n") > bound).select(node, F.lit(True).alias("_hub"))
    other = "b" if node == "a" else "a"
    salt = F.when(F.col("_hub"), F.pmod(F.xxhash64(other), F.lit(_SALTS)).cast("int")).otherwise(0)
    spread = edges.join(F.broadcast(hubs), node, "left").withColumn("_salt", salt).drop("_hub")
    copies = F.when(F.col("n") > bound, F.sequence(F.lit(0), F.lit(_SALTS - 1))).otherwise(F.array(F.lit(0)))
    return spread.join(least.select(node, "m", F.explode(copies).alias("_salt")), [node, "_salt"]).drop("_salt")


def _large_star(edges: DataFrame, count: int) -> DataFrame:
    """Hang the larger neighbours of every node on the smallest node that it knows."""
    both = edges.select("a", "b").union(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.col("a"), F.min("b")).alias("m"), F.count("*").alias("n"))
    return _with_least(both.where("b > a"), "a", least, count).select(F.col("m").alias("a"), "b").where("a <> b").distinct()


def _small_star(edges: DataFrame, count: int) -> DataFrame:
    """Hang a node and its smaller neighbours on the smallest of them; edges have a < b."""
    least = edges.groupBy("b").agg(F.min("a").alias("m"), F.count("*").alias("n"))
    moved = _with_least(edges, "b", least, count).select(F.col("m").alias("a"), F.col("a").alias("b")).where("a <> b")
    return moved.union(least.select(F.col("m").alias("a"), "b")).distinct()


def components(edges: DataFrame, max_rounds: int = 60, rows: int | None = None) -> DataFrame:
    """Return ``node, component`` for every node of ``edges(a, b)``; component is its smallest node.

    Each round joins on nodes only and is written to the shared folder, so lineage stays short and
    nothing but a row count and a checksum reaches the driver.  Self links and repeated links are
    allowed; nodes may be of any orderable type.  An empty edge table gives an empty result.
    ``rows`` says about how many links there are, where that is known.
    """
    tidy = edges.select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).where("a <> b").distinct()
    current, before = written(tidy, "edges", rows=rows), None
    for _ in range(max_rounds):
        seen = current.agg(F.count("*"), F.sum(F.pmod(F.xxhash64("a", "b"), F.lit(1 << 40)))).first()
        if seen == before or not seen[0]:
            break
        before = seen
        last, current = current, written(_small_star(_large_star(current, seen[0]), seen[0]), "edges", rows=seen[0])
        drop(last)
    else:
        raise RuntimeError(f"components did not settle in {max_rounds} rounds")
    roots = current.select(F.col("a").alias("node"), F.col("a").alias("component")).distinct()
    return current.select(F.col("b").alias("node"), F.col("a").alias("component")).union(roots)
