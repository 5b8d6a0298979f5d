"""Connected components of an edge table by alternating star contractions.

Each round is written to the shared folder and read back: a checkpoint would cut the lineage as well, but keeps the
plan's constraints, which grow with every round. The least neighbour of each node is written before it is joined, so
both sides of that join are plain exchanges, and the star of a very large component can be split between tasks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxcrack.llm.common import drop_stored, reads, stored


def _relinked(edges: DataFrame, links) -> DataFrame:
    """edges (a, b), with the least b of each a as m, turned into new edges by `links`."""
    least = stored(edges.groupBy("a").agg(F.min("b").alias("m")).select(F.col("a").alias("u"), "m"))
    out = stored(links(edges.join(least, edges["a"] == least["u"]), least).distinct())
    drop_stored(least)
    return out


def _large_star(e: DataFrame) -> DataFrame:
    """Every node links its larger neighbours to the smallest node among its neighbours and itself."""
    both = e.select("a", "b").unionByName(e.select(F.col("b").alias("a"), F.col("a").alias("b")))
    return _relinked(both, lambda j, least: j.where("b > a").select(F.col("b").alias("a"), F.least("a", "m").alias("b")))


def _small_star(e: DataFrame) -> DataFrame:
    """Every node links its smaller neighbours and itself to the smallest of them."""
    def links(j: DataFrame, least: DataFrame) -> DataFrame:
        return j.select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").unionByName(least.select(F.col("u").alias("a"), F.col("m").alias("b")))

    return _relinked(e.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b"), links)


def components(edges: DataFrame) -> DataFrame:
    """(node, root): root is the smallest node of the component. Nodes without edges are absent.

    edges: (a, b) of comparable type, loops and repeats allowed. Rounds grow with the logarithm of the longest path.
    """
    def mark(e: DataFrame):
        r = e.agg(F.count(F.lit(1)).alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("s")).first()
        return r["n"], r["s"]

    e = stored(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct())
    seen = mark(e)
    while seen[0]:
        wide = _large_star(e)
        drop_stored(e)
        e = _small_star(wide)
        drop_stored(wide)
        now = mark(e)
        if now == seen:
            break
        seen = now
    out = e.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(e.select(F.col("b").alias("node"), F.col("b").alias("root"))).distinct()
    return reads(out, e)
