"""Joins of queries and boxes that need no index, and the set and window operators around them."""

from __future__ import annotations

from functools import reduce
from operator import and_, or_

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from boxcrack.functions.predicates import intersects
from boxcrack.sources.datasets import AXES
from boxcrack.sources.leafstore import scratch

#: Queries that a nested-loop join broadcasts at most.
BROADCAST_QUERIES = 100_000


def few(queries: DataFrame, most: int = BROADCAST_QUERIES) -> bool:
    """Whether a workload is small enough to be broadcast."""
    return queries.limit(most + 1).count() <= most


def broadcast_checked(rows: DataFrame, most: int = BROADCAST_QUERIES) -> DataFrame:
    """rows with a broadcast hint, once their number is known to be small; there is no other way where this is used."""
    if not few(rows, most):
        raise ValueError(f"more than {most} rows; split the workload, or use grid_join")
    return F.broadcast(rows)


def scan_join(boxes: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """All pairs by brute force: the stated query set against all boxes, in one pass over the boxes."""
    if not few(queries):
        return grid_join(boxes, queries, d)
    return boxes.join(F.broadcast(queries), intersects(d))


def scan_counts(boxes: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    hit = scan_join(boxes, queries, d).groupBy("qid").agg(F.count(F.lit(1)).alias("n_hits"))
    return queries.select("qid").join(hit, "qid", "left").select("qid", F.coalesce("n_hits", F.lit(0)).alias("n_hits"))


#: Boxes of a grid cell, about, and cells of an axis at most.
CELL_ROWS, MOST_CELLS = 2_000, 1 << 14


def grid_join(boxes: DataFrame, queries: DataFrame, d: int, cells: int | None = None) -> DataFrame:
    """All pairs by an equi-join on grid cells of the first two axes; a pair counts in the cell of its common corner.

    The number of cells follows from the number of boxes, and a cell is no narrower than twice the mean extent, so an
    object lies in few cells; both sides are dealt by cell, and cells that hold much more than others are split at run
    time. Queries that leave an axis open are joined on the other one alone, and those that leave both open meet all.
    """
    # Queries may be long expressions, which the optimizer would multiply in every branch and filter below.
    path = scratch(queries.sparkSession, "queries")
    queries.write.parquet(path)
    queries = queries.sparkSession.read.schema(queries.schema).parquet(path)
    axes = AXES[: min(d, 2)]
    size = [F.min(f"{c}0").alias(f"a_{c}") for c in axes] + [F.max(f"{c}1").alias(f"b_{c}") for c in axes] + [F.avg(F.col(f"{c}1") - F.col(f"{c}0")).alias(f"m_{c}") for c in axes]
    span = boxes.agg(F.count(F.lit(1)).alias("n"), *size).first()
    open_ = {c: F.col(f"{c}_lo").isNull() & F.col(f"{c}_hi").isNull() for c in axes}

    def cell(v, c, many):
        low, width = span[f"a_{c}"] or 0.0, max(((span[f"b_{c}"] or 0.0) - (span[f"a_{c}"] or 0.0)) / many, 1e-12)
        return F.greatest(F.least(F.floor((v - F.lit(float(low))) / F.lit(float(width))), F.lit(many)), F.lit(-1)).cast("int")

    def joined(on: list[str], q: DataFrame) -> DataFrame:
        many = {}
        for c in on:
            fit = ((span[f"b_{c}"] or 0.0) - (span[f"a_{c}"] or 0.0)) / (2 * span[f"m_{c}"]) if span["n"] and span[f"m_{c}"] else MOST_CELLS
            many[c] = cells or max(1, min(MOST_CELLS, int(fit), round((span["n"] / CELL_ROWS) ** (1 / len(on))) + 1))
        b, inf = boxes, F.lit(float("inf"))
        for c in on:
            b = b.withColumn(f"g_{c}", F.explode(F.sequence(cell(F.col(f"{c}0"), c, many[c]), cell(F.col(f"{c}1"), c, many[c]))))
            q = q.withColumn(f"g_{c}", F.explode(F.sequence(cell(F.coalesce(F.col(f"{c}_lo"), -inf), c, many[c]), cell(F.coalesce(F.col(f"{c}_hi"), inf), c, many[c]))))
        j = b.join(q, [f"g_{c}" for c in on]).where(intersects(d))
        for c in on:  # the pair's own cell: where its common box begins
            j = j.where(F.col(f"g_{c}") == cell(F.greatest(F.col(f"{c}0"), F.coalesce(F.col(f"{c}_lo"), -inf)), c, many[c]))
        return j.drop(*[f"g_{c}" for c in on])

    kinds = [(axes, ~reduce(or_, open_.values()))]
    for c in axes if len(axes) > 1 else ():
        others = [a for a in axes if a != c]
        kinds.append((others, open_[c] & ~reduce(or_, [open_[a] for a in others])))
    # Only ways that some query takes are part of the plan.
    parts = [joined(on, queries.where(those)) for on, those in kinds if queries.where(those).head(1)]
    whole = queries.where(reduce(and_, open_.values()))
    if whole.head(1) or not parts:
        parts.append(boxes.join(broadcast_checked(whole), intersects(d)))
    return reduce(DataFrame.unionByName, parts)


def touched(boxes: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    """Objects that any query meets."""
    if few(queries):
        return boxes.join(F.broadcast(queries), intersects(d), "left_semi")
    return boxes.join(grid_join(boxes, queries, d).select("oid").distinct(), "oid", "left_semi")


def untouched(boxes: DataFrame, queries: DataFrame, d: int) -> DataFrame:
    if few(queries):
        return boxes.join(F.broadcast(queries), intersects(d), "left_anti")
    return boxes.join(grid_join(boxes, queries, d).select("oid").distinct(), "oid", "left_anti")


def leaf_overlaps(leaves: DataFrame, d: int) -> DataFrame:
    """(a, b, common): pairs of leaves whose boxes overlap, and their common volume, by the grid."""
    from boxcrack.functions.predicates import overlap

    sides = [f"{c}{e}" for c in AXES[:d] for e in (0, 1)]
    # Leaves may be a packing of all boxes, whose exchanges every use below would write again.
    leaves, path = leaves.select("leaf", *sides), scratch(leaves.sparkSession, "leaves")
    leaves.write.parquet(path)
    leaves = leaves.sparkSession.read.schema(leaves.schema).parquet(path)
    a = leaves.select(F.col("leaf").alias("a"), *sides)
    b = leaves.select(F.col("leaf").alias("b"), *[F.col(f"{c}{e}").alias(f"{c}_{end}") for c in AXES[:d] for e, end in ((0, "lo"), (1, "hi"))])
    named = [F.col(f"{c}_{end}").alias(f"b_{c}{e}") for c in AXES[:d] for e, end in ((0, "lo"), (1, "hi"))]
    met = grid_join(a, b, d).where("a < b").select("a", "b", *[F.col(s).alias(f"a_{s}") for s in sides], *named)
    return met.select("a", "b", overlap(d, "a_", "b_").alias("common"))


def interval_join(boxes: DataFrame, points: DataFrame, axis: str, at: str, width: float) -> DataFrame:
    """Pairs of a box and a point whose position lies in the box's interval on an axis, joined by buckets."""
    first, last = F.floor(F.col(f"{axis}0") / width), F.floor(F.col(f"{axis}1") / width)
    b = boxes.withColumn("bucket", F.explode(F.sequence(first, last)))
    p = points.withColumn("bucket", F.floor(F.col(at) / width))
    return b.join(p, "bucket").where((F.col(at) >= F.col(f"{axis}0")) & (F.col(at) <= F.col(f"{axis}1"))).drop("bucket")


def as_of(left: DataFrame, right: DataFrame, key: str, at: str, value: str) -> DataFrame:
    """Each left row (key, at) with the value of the latest right row (key, at, value) not after it."""
    both = left.select(key, at, F.lit(None).cast(right.schema[value].dataType).alias(value), F.lit(1).alias("side")).unionByName(
        right.select(key, at, value, F.lit(0).alias("side"))
    )
    w = Window.partitionBy(key).orderBy(at, "side").rowsBetween(Window.unboundedPreceding, 0)
    return both.withColumn("latest", F.last(value, ignorenulls=True).over(w)).where("side = 1").select(key, at, F.col("latest").alias(value))


def busiest(counts: DataFrame, k: int) -> DataFrame:
    """The k queries with most hits."""
    return counts.orderBy(F.desc("n_hits"), "qid").limit(k)


def same_answers(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows that only one of two results has; empty if the methods agree."""
    return a.exceptAll(b).withColumn("side", F.lit("a")).unionByName(b.exceptAll(a).withColumn("side", F.lit("b")))


def histogram(boxes: DataFrame, cells: int, low: float, high: float) -> DataFrame:
    """(gx, gy, n): lower corners by grid cell."""
    g = lambda c: F.floor((F.col(c) - low) * cells / (high - low)).cast("long")
    return boxes.groupBy(g("x0").alias("gx"), g("y0").alias("gy")).agg(F.count(F.lit(1)).alias("n"))
