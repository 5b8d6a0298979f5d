"""The side-code summary of leaves: everything that a crack needs, as one aggregate."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from boxcrack.functions.predicates import mbb, side_code
from boxcrack.plans.cascade import Group
from boxcrack.sources.datasets import AXES


def summarise(boxes: DataFrame, queries: DataFrame, d: int, sample: int = 0, seed: int = 0, boundary: str = "closed") -> DataFrame:
    """(leaf, side_code, n, bounds[, few]) of boxes with a column leaf.

    queries: (leaf, x_lo, x_hi, ...), the query that cracks each leaf; a batch of the directory, whose size the caller
    bounds. Partial aggregation leaves at most 3^d rows a leaf and task for the shuffle. few: a small sample as (hash,
    lower corner), each the least by another hash of the ids, so that the samples of several sides merge by their least.
    """
    j = boxes.join(F.broadcast(queries), "leaf").withColumn("side_code", side_code(d, boundary=boundary))
    corner = F.array(*[f"{c}0" for c in AXES[:d]])
    draws = [F.min(F.struct(F.xxhash64("oid", F.lit(seed + i)).alias("h"), corner.alias("at"))) for i in range(sample)]
    extra = [F.array(*draws).alias("few")] if sample else []
    return j.groupBy("leaf", "side_code").agg(F.count(F.lit(1)).alias("n"), *mbb(d), *extra)


def groups_of(rows, d: int) -> list[Group]:
    """Summary rows of one leaf as the cascade reads them."""
    return [
        Group(tuple(r["side_code"] // 3**i % 3 for i in range(d)), r["n"], [r[f"{c}0"] for c in AXES[:d]], [r[f"{c}1"] for c in AXES[:d]]) for r in rows
    ]
