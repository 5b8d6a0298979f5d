"""Headline queries at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SF_DIR = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "8")
QUERIES = int(os.environ.get("BENCH_QUERIES", "1000"))


def main() -> None:
    spark = (
        SparkSession.builder.master(f"local[{CPUS}]").appName("bench")
        .config("spark.sql.shuffle.partitions", CPUS).config("spark.driver.memory", "12g").config("spark.ui.enabled", "false")
        .config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from boxcrack.operators import joins, packed, replay
    from boxcrack.sources import datasets as D

    def inputs(data, workload, n=QUERIES):
        return D.boxes(spark, SF_DIR, data).cache(), D.queries(spark, SF_DIR, workload, data, n).cache(), D.DATASETS[data].d

    times: dict[str, float] = {}
    work: dict[str, dict] = {}

    def timed(name, run):
        t = time.perf_counter()
        row = run()
        times[name] = round(time.perf_counter() - t, 3)
        if row is not None:
            work[name] = row

    each: dict[str, list] = {}

    def total(name, data, workload, n=QUERIES, **kw):
        b, q, d = inputs(data, workload, n)
        b.count(), q.count()
        cols = ["n_hits", "scanned", "moved", "nodes", "adapt_s", "search_s", "scan_s"]

        def run():
            r = replay.replay(b, q, d, **kw).groupBy("qid").agg(*[F.sum(c).alias(c) for c in cols], F.max("build_s").alias("build_s")).orderBy("qid").toPandas()
            each[name] = (r.adapt_s + r.search_s + r.scan_s).tolist()
            return {**{c: r[c].sum().item() for c in cols}, "build_s": r.build_s.max().item() if len(r) else 0.0}

        return run

    spark.range(10).count()
    timed("warm_up", total("warm_up", "u2", "uniform", 10))
    del times["warm_up"], work["warm_up"]
    # One tree over all boxes, as the methods are described; the sharded ones are dealt by the number of boxes.
    pairs = (("u2", "uniform"), ("u3", "uniform"), ("thin2", "uniform"), ("band2", "clustered"), ("trip3", "uniform"))
    methods = {"cbt": {}, "cbts": {"stochastic": True}, "slicer": {"method": "slicer"}, "kda": {"method": "kd_adaptive"}, "str": {"method": "packed"}}
    cases = {f"{m}_{data}_{w}": (data, w, {**kw, "shards": 1}) for data, w in pairs for m, kw in methods.items() if data != "u3" or m != "cbts"}
    cases |= {"kdp_u2_uniform": ("u2", "uniform", {"method": "kd_progressive", "shards": 1}), "kdg_u2_uniform": ("u2", "uniform", {"method": "kd_greedy", "shards": 1})}
    cases |= {"cbt_u2_sequential": ("u2", "sequential", {"shards": 1}), "cbts_u2_sequential": ("u2", "sequential", {"stochastic": True, "shards": 1})}
    cases |= {"cbt_sharded_u2_uniform": ("u2", "uniform", {}), "slicer_sharded_u2_uniform": ("u2", "uniform", {"method": "slicer"})}
    for name, (data, workload, kw) in cases.items():
        timed(name, total(name, data, workload, **kw))
    for m in ("cbt", "slicer", "kda"):  # longer workloads: the others keep scanning, the cracked tree does not
        timed(f"{m}_u2_uniform_x5", total(f"{m}_u2_uniform_x5", "u2", "uniform", 5 * QUERIES, **methods[m], shards=1))
    b, q, d = inputs("u2", "uniform", 100)
    timed("scan_join_u2_100", lambda: joins.scan_counts(b, q, d).agg(F.sum("n_hits")).first() and None)
    timed("grid_join_u2_100", lambda: joins.grid_join(b, q, d).count() and None)

    def packed_run():
        tiled = packed.leaves_of(b, d).cache()
        leaves = packed.directory(tiled, d).cache()
        packed.counts(tiled, leaves, q, d).agg(F.sum("n_hits")).first()
        tiled.unpersist(), leaves.unpersist()

    timed("str_spark_u2_100", packed_run)

    def overtakes(mine: list, theirs: list, width: int = 100) -> int | None:
        """From which query on the mean over `width` queries stays below the other's."""
        ahead = [sum(mine[k : k + width]) < sum(theirs[k : k + width]) for k in range(max(1, len(mine) - width + 1))]
        behind = [k for k, x in enumerate(ahead) if not x]
        return 0 if not behind else behind[-1] + 1 if behind[-1] + 1 < len(ahead) else None

    seconds = lambda w: w["build_s"] + w["adapt_s"] + w["search_s"] + w["scan_s"]
    lead = {
        f"{data}_{w}": {m: round(seconds(work[f"{m}_{data}_{w}"]) / seconds(work[f"cbt_{data}_{w}"]), 2) for m in (*methods, "kdp", "kdg") if m != "cbt" and f"{m}_{data}_{w}" in work}
        for data, w in pairs
    }
    lead["u2_uniform_x5"] = {m: round(seconds(work[f"{m}_u2_uniform_x5"]) / seconds(work["cbt_u2_uniform_x5"]), 2) for m in ("slicer", "kda")}
    print(json.dumps({
        "metric": "total seconds of headline queries", "value": round(sum(times.values()), 3), "unit": "sec", "queries": times, "sf": os.path.basename(SF_DIR.rstrip("/")),
        "n_queries": QUERIES, "kernel_seconds": {k: round(seconds(w), 3) for k, w in work.items()}, "times_as_long_as_cbt": lead,
        "overtakes_static_at": {f"{data}_{w}": overtakes(each[f"cbt_{data}_{w}"], each[f"str_{data}_{w}"]) for data, w in pairs},
        "sequential_seconds_over_static_build": round(seconds(work["cbts_u2_sequential"]) / max(work["str_u2_uniform"]["build_s"], 1e-9), 2),
        "work": {k: {c: w[c] for c in ("n_hits", "scanned", "moved", "nodes")} for k, w in work.items()},
    }))


if __name__ == "__main__":
    main()
