"""Replays: a workload's queries, in order, against any method, one Spark partition a shard.

A leaf's evolution depends only on its objects and on the ordered queries that meet it, so a forest of independent
trees over disjoint shards gives the same answers as one tree, without exchanges between shards. Boxes are
range-partitioned by their lower corners, which sizes the shards by themselves whatever the skew; each partition builds
its method and runs through the workload. The workload is stated and small against the data (MAX_QUERIES is checked),
so it goes to every shard as one read-only array.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxcrack.functions.predicates import intersects, max_extents, mbb
from boxcrack.operators import baselines
from boxcrack.operators.kernel import COUNTERS, INT_COUNTERS, CrackedTree
from boxcrack.sources.datasets import AXES
from boxcrack.sources.leafstore import scratch

METHODS = {
    "cbt": CrackedTree,
    "scan": baselines.Scan,
    "slicer": baselines.Slicer,
    "kd_adaptive": baselines.AdaptiveKD,
    "kd_progressive": baselines.ProgressiveKD,
    "kd_greedy": baselines.GreedyProgressiveKD,
    "packed": baselines.PackedTree,
    "inserted": baselines.InsertedTree,
}
POINT_METHODS = ("slicer", "kd_adaptive", "kd_progressive", "kd_greedy")
#: Queries of a workload at most: 80 bytes each at d = 4, so 160 MB on each executor at the very most.
MAX_QUERIES = 2_000_000
#: Boxes of a shard at most (16 MB an axis), and at least where more shards only serve to use all cores.
SHARD_ROWS, LEAST_ROWS = 1_000_000, 20_000

_SCHEMA = "qid bigint, shard int, seq bigint, " + ", ".join(
    f"{c} {'double' if c.endswith('_s') else 'bigint'}" for c in COUNTERS
) + ", build_s double, bytes bigint"


def query_array(queries: DataFrame, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """qid, lower and upper faces of a workload in the order of qid; open sides are infinite."""
    pdf = queries.orderBy("qid").limit(MAX_QUERIES + 1).toPandas()
    if len(pdf) > MAX_QUERIES:
        raise ValueError(f"a workload has at most {MAX_QUERIES} queries; replay it in parts")
    return _faces_of(pdf, d)


def _faces_of(pdf: pd.DataFrame, d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    lo = np.stack([pdf[f"{c}_lo"].to_numpy(float) for c in AXES[:d]], 1) if len(pdf) else np.zeros((0, d))
    hi = np.stack([pdf[f"{c}_hi"].to_numpy(float) for c in AXES[:d]], 1) if len(pdf) else np.zeros((0, d))
    return pdf["qid"].to_numpy(np.int64), np.where(np.isnan(lo), -np.inf, lo), np.where(np.isnan(hi), np.inf, hi)


def shards_for(spark: SparkSession, n: int) -> int:
    """Shards for so many boxes: none over SHARD_ROWS, and enough for the cluster's cores unless they would get tiny."""
    return max(1, -(-n // SHARD_ROWS), min(spark.sparkContext.defaultParallelism, n // LEAST_ROWS))


def sharded(boxes: DataFrame, shards: int | None) -> DataFrame:
    """Boxes dealt to so many partitions by their lower corners, by default as many as their number asks for.

    shards=1 keeps them in one tree, as the method is described; its counters by query are those of the whole.
    """
    shards = shards_for(boxes.sparkSession, boxes.count()) if shards is None else shards
    return boxes.coalesce(1) if shards == 1 else boxes.repartitionByRange(shards, "x0", "y0")


def columns_of(batches: Iterator[pd.DataFrame], d: int) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    parts = list(batches)
    pdf = pd.concat(parts, ignore_index=True) if parts else pd.DataFrame(columns=["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]])
    pdf = pdf.sort_values("oid", kind="stable")  # the same tree whatever the order of arrival
    lo = np.stack([pdf[f"{c}0"].to_numpy(float) for c in AXES[:d]], 1)
    hi = np.stack([pdf[f"{c}1"].to_numpy(float) for c in AXES[:d]], 1)
    return np.ascontiguousarray(lo), np.ascontiguousarray(hi), pdf["oid"].to_numpy(np.int64)


def _stretch(boxes: DataFrame, d: int, method: str, extent: str) -> dict:
    """The settings of a point method: how far windows are stretched."""
    if method not in POINT_METHODS:
        return {}
    row = max_extents(boxes, d).first() if extent == "data" else None
    return {"extent": np.array([0.0 if row is None or v is None else v for v in (row or [0.0] * d)])}


def _answered(method: str, lo, hi, ids, workload, shard: int, settings: dict, warm=None) -> pd.DataFrame:
    """One shard: build the method, run the warming queries unmeasured (their time is building), then the workload."""
    import time

    t = time.perf_counter()
    index = METHODS[method](lo, hi, ids, **settings)
    for a, b in zip(*warm[1:], strict=True) if warm is not None else ():
        index.query(a, b)
    built = time.perf_counter() - t
    qid, qlo, qhi = workload
    met = np.flatnonzero(((lo.min(0) <= qhi) & (hi.max(0) >= qlo)).all(1))
    rows = []
    for i in met.tolist():
        w, _ = index.query(qlo[i], qhi[i])
        rows.append((int(qid[i]), shard, i, *[getattr(w, c) for c in COUNTERS]))
    return pd.DataFrame(rows, columns=["qid", "shard", "seq", *COUNTERS]).assign(build_s=built, bytes=index.bytes())


def replay(boxes: DataFrame, queries: DataFrame, d: int, method: str = "cbt", shards: int | None = None, extent: str = "data",
           build_by: DataFrame | None = None, **settings) -> DataFrame:
    """A row for each query and shard: hits, work counters, seconds, and what building took before the first query.

    extent: "data" stretches the windows of point methods by the data's largest extents, "none" for true points.
    build_by: a light workload that only builds the index; it runs first, and its seconds count as building.
    """
    settings |= _stretch(boxes, d, method, extent)
    shared = boxes.sparkSession.sparkContext.broadcast((query_array(queries, d), None if build_by is None else query_array(build_by, d), settings))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        workload, warm, settings = shared.value
        lo, hi, ids = columns_of(batches, d)
        if len(ids):
            yield _answered(method, lo, hi, ids, workload, TaskContext.get().partitionId(), settings, warm)

    cols = ["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]]
    return sharded(boxes.select(*cols), shards).mapInPandas(run, _SCHEMA)


def routed(boxes: DataFrame, queries: DataFrame, d: int, method: str = "cbt", shards: int | None = None, extent: str = "data", **settings) -> DataFrame:
    """As replay, for workloads of any size: each query is routed to the shards whose boxes it meets, and shards and their
    queries are cogrouped, so no task holds the whole workload.

    Shards are ranges of the first axis between approximate quantiles; shards of equal corners alone are told apart by the
    second axis.
    """
    settings |= _stretch(boxes, d, method, extent)
    cols = ["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]]
    n = shards_for(boxes.sparkSession, boxes.count()) if shards is None else shards
    side = max(1, round(n**0.5))
    def part(axis: str, k: int) -> Column:
        cuts = boxes.approxQuantile(axis, [i / k for i in range(1, k)], 0.01) if k > 1 else []
        return sum(((F.col(axis) >= F.lit(c)).cast("int") for c in sorted(set(cuts))), F.lit(0))

    dealt = boxes.select(*cols).withColumn("shard", part("x0", side) * side + part("y0", -(-n // side)))
    covers = dealt.groupBy("shard").agg(*mbb(d)).withColumn("goes_to", F.col("shard") + 0).drop("shard")  # a row a shard
    faces = [f"{c}_{e}" for c in AXES[:d] for e in ("lo", "hi")]
    sent = queries.join(F.broadcast(covers), intersects(d)).select("goes_to", "qid", *faces)

    def run(key: tuple, rows: pd.DataFrame, asked: pd.DataFrame) -> pd.DataFrame:
        lo, hi, ids = columns_of(iter([rows]), d)
        if not len(ids) or not len(asked):
            return pd.DataFrame(columns=["qid", "shard", "seq", *COUNTERS, "build_s", "bytes"])
        return _answered(method, lo, hi, ids, _faces_of(asked.sort_values("qid"), d), int(key[0]), settings)

    return dealt.groupBy("shard").cogroup(sent.groupBy("goes_to")).applyInPandas(run, _SCHEMA)


def kept(rows: DataFrame) -> DataFrame:
    """Rows of a replay, stored: what reads them twice reads the same run, and the index is built once."""
    path = scratch(rows.sparkSession, "replay")
    rows.write.parquet(path)
    return rows.sparkSession.read.schema(rows.schema).parquet(path)


def totals(queries: DataFrame, rows: DataFrame) -> DataFrame:
    """(qid, n_hits and all counters) summed over shards; queries that met nothing are there with zeros."""
    sums = rows.groupBy("qid").agg(*[F.sum(c).alias(c) for c in COUNTERS])
    zero = {c: F.coalesce(F.col(c), F.lit(0 if c in INT_COUNTERS else 0.0)).alias(c) for c in COUNTERS}
    return queries.select("qid").join(sums, "qid", "left").select("qid", *zero.values())


def counts(boxes: DataFrame, queries: DataFrame, d: int, **kw) -> DataFrame:
    """(qid, n_hits) of each query."""
    return totals(queries, replay(boxes, queries, d, **kw)).select("qid", "n_hits")


def found(boxes: DataFrame, queries: DataFrame, d: int, method: str = "cbt", shards: int | None = None, **settings) -> DataFrame:
    """(qid, oid): the answers themselves, through the method's tree."""
    shared = boxes.sparkSession.sparkContext.broadcast(query_array(queries, d))
    kind = METHODS[method]

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        qid, qlo, qhi = shared.value
        lo, hi, ids = columns_of(batches, d)
        if not len(ids):
            return
        index = kind(lo, hi, ids, **settings)
        for i in range(len(qid)):
            _, rows = index.query(qlo[i], qhi[i], collect=True)
            hit = np.concatenate(rows) if rows else np.zeros(0, np.int64)
            yield pd.DataFrame({"qid": np.full(len(hit), qid[i]), "oid": ids[hit]})

    cols = ["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]]
    return sharded(boxes.select(*cols), shards).mapInPandas(run, "qid bigint, oid bigint")


def final_leaves(boxes: DataFrame, queries: DataFrame, d: int, shards: int | None = None, **settings) -> DataFrame:
    """The leaf directory that a workload leaves behind: shard, leaf, kind, n, exactness of the box, bounds."""
    shared = boxes.sparkSession.sparkContext.broadcast(query_array(queries, d))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        qid, qlo, qhi = shared.value
        lo, hi, ids = columns_of(batches, d)
        if not len(ids):
            return
        index = CrackedTree(lo, hi, ids, **settings)
        for i in range(len(qid)):
            index.query(qlo[i], qhi[i])
        rows = []
        for k, leaf in enumerate(index.leaves()):
            r = index.rows_of(leaf)
            tight = bool((leaf.lo == lo[r].min(0)).all() and (leaf.hi == hi[r].max(0)).all())
            covers = bool((leaf.lo <= lo[r].min(0)).all() and (leaf.hi >= hi[r].max(0)).all())
            rows.append((TaskContext.get().partitionId(), k, "regular" if leaf.regular else "irregular", len(r), tight, covers, leaf.lo.tolist(), leaf.hi.tolist()))
        yield pd.DataFrame(rows, columns=["shard", "leaf", "kind", "n", "tight", "covers", "lo", "hi"])

    cols = ["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]]
    return sharded(boxes.select(*cols), shards).mapInPandas(
        run, "shard int, leaf int, kind string, n bigint, tight boolean, covers boolean, lo array<double>, hi array<double>"
    )


def quality(boxes: DataFrame, queries: DataFrame, d: int, shards: int | None = None, **settings) -> DataFrame:
    """shard, leaves, margin, area, overlap, dead space, mean_fill, height, fan_out, bytes after a workload."""
    shared = boxes.sparkSession.sparkContext.broadcast(query_array(queries, d))

    def run(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        from pyspark import TaskContext

        qid, qlo, qhi = shared.value
        lo, hi, ids = columns_of(batches, d)
        if not len(ids):
            return
        index = CrackedTree(lo, hi, ids, **settings)
        for i in range(len(qid)):
            index.query(qlo[i], qhi[i])
        yield pd.DataFrame([{"shard": TaskContext.get().partitionId(), **index.quality(), "bytes": index.bytes()}])

    cols = ["oid", *[f"{c}{e}" for c in AXES[:d] for e in (0, 1)]]
    return sharded(boxes.select(*cols), shards).mapInPandas(
        run, "shard int, leaves bigint, margin double, area double, overlap double, dead double, mean_fill double, height bigint, fan_out double, bytes bigint"
    )


# -- measures over replay totals


def cumulative(rows: DataFrame, value: str, start: float = 0.0) -> DataFrame:
    """(qid, value, total): the running sum over the workload, from a start (the build, for static trees).

    A workload is a small ordered table (at most MAX_QUERIES rows), so the one ordered window over it is bounded.
    """
    w = Window.orderBy("qid").rowsBetween(Window.unboundedPreceding, 0)
    return rows.select("qid", value, (F.sum(value).over(w) + start).alias("total"))


def moving_average(rows: DataFrame, value: str, width: int) -> DataFrame:
    w = Window.orderBy("qid").rowsBetween(1 - width, 0)
    return rows.select("qid", F.avg(value).over(w).alias("average"))


def breakdown(rows: DataFrame) -> DataFrame:
    """(phase, seconds): adaptation, search and scan, disjoint."""
    s = rows.agg(*[F.sum(c).alias(c) for c in ("adapt_s", "search_s", "scan_s")])
    return s.unpivot([], ["adapt_s", "search_s", "scan_s"], "phase", "seconds")


def overtakes(a: DataFrame, b: DataFrame, value: str) -> DataFrame:
    """One row: the first query from which a's value stays below b's to the end; null if it never does."""
    j = a.select("qid", F.col(value).alias("a")).join(b.select("qid", F.col(value).alias("b")), "qid")
    worst = j.where("a >= b").agg(F.max("qid").alias("last"))
    ends = j.agg(F.max("qid").alias("end"), F.min("qid").alias("start"))
    return worst.join(F.broadcast(ends)).select(  # two one-row sides
        F.when(F.col("last").isNull(), F.col("start")).when(F.col("last") < F.col("end"), F.col("last") + 1).alias("qid")
    )


def convergence(rows: DataFrame) -> DataFrame:
    """One row: the last query that still cracked something, and the first after which no irregular leaf is left."""
    done = F.when(F.col("irregular") == 0, F.col("qid"))
    return rows.agg(F.max(F.when(F.col("cracks") > F.col("aborts"), F.col("qid"))).alias("last_change"), F.min(done).alias("all_regular"))


def speedup(rows: DataFrame, other: DataFrame, value: str) -> DataFrame:
    a, b = rows.agg(F.sum(value).alias("a")), other.agg(F.sum(value).alias("b"))
    return a.join(F.broadcast(b)).select((F.col("b") / F.col("a")).alias("speedup"))


def time_per_query(runs: DataFrame) -> DataFrame:
    """(qid, seconds): mean over repeated runs of adaptation, search and scan; runs: replay totals with a column run."""
    return runs.groupBy("qid").agg(F.avg(F.col("adapt_s") + F.col("search_s") + F.col("scan_s")).alias("seconds"))


def write_metrics(rows: DataFrame, path: str, method: str, workload: str) -> None:
    """Append replay rows to a Parquet table of metrics, partitioned by method and workload."""
    tagged = rows.withColumns({"method": F.lit(method), "workload": F.lit(workload)})
    tagged.write.mode("append").partitionBy("method", "workload").parquet(path)


def node_counts(rows: DataFrame) -> DataFrame:
    """(qid, kind, nodes): regular and irregular leaves and internal nodes after each query."""
    kinds = ["regular", "irregular", "internal"]
    return rows.select("qid", *kinds).unpivot(["qid"], kinds, "kind", "nodes")
