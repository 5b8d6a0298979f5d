"""Sort-tile-recursive packing as a Spark plan: the static tree at the scale of the data.

Boxes are dealt once, to ranges of the first order that hold whole slabs: the rows where ranges begin are found first, by
narrow passes, so all further orders stay inside a range. Where such a row ties with the one before it, ranks come from
ranges that need not be exact: a row's rank is its place in the range plus the counts of the ranges before, and slabs are
dealt once more. No task holds a whole order either way.
"""

from __future__ import annotations

import math
from collections.abc import Callable
from functools import reduce
from operator import or_

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from boxcrack.functions.predicates import intersects, mbb
from boxcrack.operators.joins import broadcast_checked
from boxcrack.sources.datasets import AXES


#: Rows of a range of the first order, about.
RANGE_ROWS = 1_000_000


def reached(bounds: list, at: Callable[..., Column]) -> Column:
    """How many of the ascending bounds a row has reached, by halving; at: whether it is at a bound or beyond it."""

    def among(low: int, high: int) -> Column:
        mid = (low + high) // 2
        return F.lit(low) if low == high else F.when(at(bounds[mid]), among(mid + 1, high)).otherwise(among(low, mid))

    return among(0, len(bounds))


def rows_at(df: DataFrame, key: str, tie: str, places: list[int], n: int) -> list[tuple] | None:
    """(key, tie) of the rows at these places, over 0, of the order of key, then tie; None where one can't be told from the row before.

    n: rows of df. Approximate quantiles only bound the few rows around each place, which are then put in order.
    """
    if not places:
        return []
    error = 1 / (100 * (len(places) + 1))
    bounds = sorted(set(df.approxQuantile(key, [min(max(k / n + s * error, 0.0), 1.0) for k in places for s in (-2, 2)], error)))
    part = df.select(key, tie, reached(bounds, lambda b: F.col(key) >= F.lit(b)).alias("_b"), F.spark_partition_id().alias("_s"))
    want, before = [], 0
    for b, size in sorted(part.groupBy("_b").count().collect()):
        want += [(b, k - before) for k in places if before <= k < before + size]
        before += size
    if len(want) < len(places):
        return None
    # By a column that is no function of the row, the filter stays above the key; below, it would compute the key for each bound.
    near = part.where(F.col("_b").isin(sorted({b for b, _ in want})) & (F.col("_s") >= 0)).drop("_s")
    local = near.withColumn("_r", F.row_number().over(Window.partitionBy("_b").orderBy(key, tie)) - 1)
    found = {(r["_b"], r["_r"]): (r[key], r[tie]) for r in local.where(reduce(or_, [(F.col("_b") == b) & F.col("_r").isin(k, k - 1) for b, k in want])).collect()}
    rows = [found[x] for x in want]
    if any(v is None or t is None or v != v or found.get((b, k - 1)) == (v, t) for (b, k), (v, t) in zip(want, rows, strict=True)):
        return None
    return rows


def ranked(df: DataFrame, key: str, tie: str, partitions: int) -> DataFrame:
    """df with `rank`: the row's place, from 0, in the order of key, then tie."""
    bounds = sorted(set(df.approxQuantile(key, [k / partitions for k in range(1, partitions)], 0.01)))
    at = F.size(F.filter(F.array(*[F.lit(b) for b in bounds]).cast("array<double>"), lambda b: b <= F.col(key)))
    part = df.withColumn("_p", at)
    local = part.withColumn("_r", F.row_number().over(Window.partitionBy("_p").orderBy(key, tie)) - 1)
    sizes = part.groupBy("_p").agg(F.count(F.lit(1)).alias("_n"))
    before = sizes.select("_p", (F.sum("_n").over(Window.orderBy("_p").rowsBetween(Window.unboundedPreceding, 0)) - F.col("_n")).alias("_b"))
    return local.join(F.broadcast(before), "_p").withColumn("rank", F.col("_r") + F.col("_b")).drop("_p", "_r", "_b")  # a row a range


def leaves_of(boxes: DataFrame, d: int, fan: int = 16, partitions: int | None = None) -> DataFrame:
    """boxes with `leaf`: slabs by the centre of the first axis, each cut by the next axis and so on, at most fan objects a leaf.

    partitions: ranges of the first order; by default from the number of boxes.
    """
    n = boxes.count()
    pages, left = max(1, math.ceil(n / fan)), max(1, n)
    parts = partitions or max(boxes.sparkSession.sparkContext.defaultParallelism, -(-n // RANGE_ROWS))
    centres = {c: ((F.col(f"{c}0") + F.col(f"{c}1")) / 2).alias(f"c_{c}") for c in AXES[:d]}
    r, within, leaf = boxes, ["slab"], F.lit(0).cast("long")
    for i, c in enumerate(AXES[:d]):
        axes, key = d - i, f"c_{c}"
        size = math.ceil(pages ** ((axes - 1) / axes) - 1e-9) * fan if axes > 1 else fan
        cuts = math.ceil(left / size)
        if i == 0:
            step = math.ceil(cuts / parts) * size
            begins = rows_at(boxes.select("oid", centres[c]), key, "oid", list(range(step, n, step)), n)
            if begins is None:
                r = ranked(r.select("*", centres[c]), key, "oid", parts).withColumnRenamed("rank", "place")
            else:
                at = reached(begins, lambda b, k=key: (F.col(k) > F.lit(b[0])) | ((F.col(k) == F.lit(b[0])) & (F.col("oid") >= F.lit(b[1]))))
                # Centres are computed again rather than sent along.
                r, within = r.select("*", centres[c]).withColumn("_p", at).drop(key).repartition("_p").select("*", centres[c]), ["_p", "slab"]
                r = r.withColumn("place", F.col("_p") * F.lit(step).cast("long") + F.row_number().over(Window.partitionBy("_p").orderBy(key, "oid")) - 1)
        else:
            r = r.select("*", centres[c]).withColumn("place", F.row_number().over(Window.partitionBy(*within).orderBy(key, "oid")) - 1)
        leaf = (F.col("slab") if i else leaf) * cuts + F.floor(F.col("place") / size)
        r = r.withColumn("slab", leaf.cast("long")).drop("place", key)
        pages, left = math.ceil(size / fan), size
    return r.withColumnRenamed("slab", "leaf").drop("_p")


def directory(tiled: DataFrame, d: int) -> DataFrame:
    """(leaf, n, bounds) of each leaf."""
    return tiled.groupBy("leaf").agg(F.count(F.lit(1)).alias("n"), *mbb(d))


def levels(leaves: DataFrame, d: int, fan: int = 16) -> list[DataFrame]:
    """The levels above the leaves up to the root: (node, n children, bounds); leaves keep their tiling order."""
    out, level = [], leaves.select(F.col("leaf").alias("node"), *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)])
    size = level.agg(F.max("node")).first()[0]
    while size is not None and size > 0:
        level = level.groupBy(F.floor(F.col("node") / fan).cast("long").alias("node")).agg(F.count(F.lit(1)).alias("n"), *mbb(d)).select(
            "node", "n", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]
        )
        out.append(level)
        size //= fan
    return out


def counts(tiled: DataFrame, leaves: DataFrame, queries: DataFrame, d: int, fan: int = 16) -> DataFrame:
    """(qid, n_hits): queries go down the levels to the leaves that they meet, then to the objects of these."""
    faces = [f"{c}_{e}" for c in AXES[:d] for e in ("lo", "hi")]
    met = search(queries, levels(leaves, d, fan), leaves, d, fan).join(broadcast_checked(queries.select("qid", *faces)), "qid")
    hit = tiled.join(met, "leaf").where(intersects(d)).groupBy("qid").agg(F.count(F.lit(1)).alias("n_hits"))
    return queries.select("qid").join(hit, "qid", "left").select("qid", F.coalesce("n_hits", F.lit(0)).alias("n_hits"))


def search(queries: DataFrame, all_levels: list[DataFrame], leaves: DataFrame, d: int, fan: int = 16) -> DataFrame:
    """(qid, leaf) met, going down level by level: each level joins only the children of the nodes met above."""
    faces = [f"{c}_{e}" for c in AXES[:d] for e in ("lo", "hi")]
    q = broadcast_checked(queries)
    if not all_levels:
        return leaves.join(q, intersects(d)).select("qid", "leaf")
    at = all_levels[-1].join(q, intersects(d)).select("qid", F.col("node").alias("up"), *faces)
    below = [x.withColumn("up", F.floor(F.col("node") / fan)) for x in all_levels[-2::-1]]
    below.append(leaves.withColumnRenamed("leaf", "node").withColumn("up", F.floor(F.col("node") / fan)))
    at = reduce(lambda a, x: x.join(a, "up").where(intersects(d)).select("qid", F.col("node").alias("up"), *faces), below, at)
    return at.select("qid", F.col("up").alias("leaf"))
