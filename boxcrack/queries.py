"""Named queries over the given tables, one for each method, variant, baseline, measure and operator, with their SQL.

Every engine-backed query returns answers, so brute-force SQL checks the adaptive path itself.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from boxcrack.functions import predicates
from boxcrack.operators import joins, packed, replay
from boxcrack.operators.engine import CrackedBoxIndex
from boxcrack.plans import cascade, mask
from boxcrack.sources import datasets as D
from boxcrack.sources.leafstore import scratch

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Queries of a workload here; the bench runs longer ones.
N = 100
#: All sequential queries (their corners walk along the whole diagonal), and the long workloads.
ALL, LONG, LONGEST = 1000, 10_000, 100_000


def add(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLES[name] = sql


def _inputs(spark, sf_dir, data, workload, n=N):
    return D.boxes(spark, sf_dir, data), D.queries(spark, sf_dir, workload, data, n), D.DATASETS[data].d


# -- data sets and workloads


def _stats(data: str) -> Query:
    def run(spark, sf_dir):
        d = D.DATASETS[data].d
        b = D.boxes(spark, sf_dir, data)
        parts = [F.count(F.lit(1)).alias("n")]
        for c in D.AXES[:d]:
            e = F.col(f"{c}1") - F.col(f"{c}0")
            parts += [F.round(F.max(e), 4).alias(f"max_{c}"), F.round(F.avg(e), 4).alias(f"mean_{c}")]
        return b.agg(*parts)

    return run


def _stats_sql(data: str) -> str:
    parts = "".join(f", round(max({c}1 - {c}0), 4) AS max_{c}, round(avg({c}1 - {c}0), 4) AS mean_{c}" for c in D.AXES[: D.DATASETS[data].d])
    return f"SELECT CAST(count(*) AS BIGINT) AS n{parts} FROM ({D.DATASETS[data].sql('duckdb')}) b"


for _data in D.DATASETS:
    add(f"boxes_{_data}_stats", _stats(_data), _stats_sql(_data))

def _rounded(data: str) -> list[str]:
    return [f"{c}_{e}" for c in D.AXES[: D.DATASETS[data].d] for e in ("lo", "hi")]


for _w, _data in (("uniform", "trip3"), ("datadist", "lake2")):
    _c = _rounded(_data)
    add(
        f"workload_{_w}_{_data}",
        lambda s, p, w=_w, x=_data, c=_c: D.queries(s, p, w, x, N).select("qid", *[F.round(k, 6).alias(k) for k in c]),
        f"SELECT CAST(qid AS BIGINT) AS qid, {', '.join(f'round({k}, 6) AS {k}' for k in _c)} FROM ({D.WORKLOADS[_w](_data, N, 'duckdb')}) w",
    )

#: Workloads over the uniform boxes, posed by the orders: (workload, data, name's end, share of the diagonal that is walked).
POSED = (
    ("uniform", "u2", "", 1.0), ("uniform", "u3", "", 1.0), ("clustered", "u2", "", 1.0), ("partial", "u2", "", 1.0),
    ("sequential", "u2", "", N / ALL), ("sequential", "u2", "_all", 1.0),
)
for _w, _data, _end, _share in POSED:
    _c = _rounded(_data)
    add(
        f"workload_{_w}_{_data}{_end}",
        lambda s, p, w=_w, x=_data, c=_c, part=_share: D.posed_queries(s, p, w, x, part).select("qid", *[F.round(k, 6).alias(k) for k in c]),
        f"SELECT qid, {', '.join(f'round({k}, 6) AS {k}' for k in _c)} FROM ({D.posed(_w, _data, 'duckdb', _share)}) w",
    )

_sides = "(x_hi - x_lo) * (y_hi - y_lo)"
add(
    "workload_coverage",
    lambda s, p: D.posed_queries(s, p, "uniform", "u2").agg(F.round(F.avg(F.expr(_sides)) / 100, 8).alias("coverage")),
    f"SELECT round(avg({_sides}) / 100, 8) AS coverage FROM ({D.posed('uniform', 'u2', 'duckdb')}) w",
)


# -- answers of every method


def _counts(data: str, workload: str, n: int = N, **kw) -> Query:
    def run(spark, sf_dir):
        b, q, d = _inputs(spark, sf_dir, data, workload, n)
        return replay.counts(b, q, d, **kw)

    return run


CASES = (
    ("u2", "uniform"), ("u2", "clustered"), ("u2", "sequential"), ("u2", "partial"), ("u3", "uniform"), ("p2", "uniform"),
    ("thin2", "uniform"), ("thin2", "clustered"), ("thin2", "partial"), ("band2", "uniform"), ("band2", "clustered"), ("lake2", "datadist"),
    ("trip3", "uniform"), ("env3", "uniform"), ("emb3", "uniform"), ("emb4", "uniform"), ("emb8", "uniform"), ("dup2", "uniform"),
    ("u2_1of8", "uniform"), ("u2_2of8", "uniform"), ("u2_4of8", "uniform"),
)
for _data, _w in CASES:
    _sql = D.counts_sql(_data, _w, N)
    add(f"cbt_counts_{_data}_{_w}", _counts(_data, _w), _sql)
    add(f"cbts_counts_{_data}_{_w}", _counts(_data, _w, stochastic=True), _sql)
for _name, _kw in (("cbt", {}), ("cbts", {"stochastic": True})):
    add(f"{_name}_counts_u2_sequential_all", _counts("u2", "sequential", ALL, **_kw), D.counts_sql("u2", "sequential", ALL))
for _data, _w in (("u2", "uniform"), ("u2", "clustered"), ("u2", "partial"), ("u3", "uniform"), ("trip3", "uniform")):
    for _name, _kw in (("cbt", {}), ("cbts", {"stochastic": True})):
        add(f"{_name}_counts_{_data}_{_w}_10k", _counts(_data, _w, LONG, **_kw), D.counts_sql(_data, _w, LONG))
add("cbt_counts_u2_uniform_100k", _counts("u2", "uniform", LONGEST), D.counts_sql("u2", "uniform", LONGEST))


def _routed(spark, sf_dir, **kw):
    """Queries routed to shards by a join, shards and their queries cogrouped."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", ALL)
    return replay.totals(q, replay.routed(b, q, d, **kw)).select("qid", "n_hits")


add("cbt_routed_counts_u2", lambda s, p: _routed(s, p, shards=6), D.counts_sql("u2", "uniform", ALL))
add("kda_routed_counts_u2", lambda s, p: _routed(s, p, shards=4, method="kd_adaptive"), D.counts_sql("u2", "uniform", ALL))


def _prebuilt(spark, sf_dir):
    """Answers of an index that a light workload built beforehand."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    light = D.queries(spark, sf_dir, "clustered", "u2", ALL)
    return replay.totals(q, replay.replay(b, q, d, build_by=light)).select("qid", "n_hits")


add("cbt_prebuilt_counts_u2", _prebuilt, D.counts_sql("u2", "uniform", N))
for _data, _w in (("u2", "uniform"), ("u3", "uniform"), ("p2", "uniform"), ("thin2", "uniform"), ("band2", "uniform"), ("lake2", "datadist"), ("trip3", "uniform"), ("env3", "uniform")):
    add(f"scan_counts_{_data}", lambda s, p, x=_data, w=_w: joins.scan_counts(*_inputs(s, p, x, w)), D.counts_sql(_data, _w, N))

VARIANTS = {
    "grid": {"pieces": "grid"}, "eager": {"bounds": "eager"}, "dynamic": {"storage": "dynamic"}, "fixedaxis": {"order": "fixed"},
    "cap1024": {"leaf_cap": 1024}, "cap16_fan4": {"leaf_cap": 16, "fan_max": 4}, "quadratic": {"split": "quadratic"}, "randomtie": {"tie": "random"},
    "sharded": {"shards": 4},
}
for _v, _kw in VARIANTS.items():
    add(f"cbt_{_v}_counts_u2", _counts("u2", "uniform", **_kw), D.counts_sql("u2", "uniform", N))

for _m, _short in (("slicer", "slicer"), ("kd_adaptive", "kda"), ("kd_progressive", "kdp"), ("kd_greedy", "kdg"), ("packed", "str_kernel")):
    for _data, _w in (("u2", "uniform"), ("u2", "partial"), ("u3", "uniform"), ("thin2", "uniform"), ("trip3", "uniform")):
        add(f"{_short}_counts_{_data}_{_w}", _counts(_data, _w, method=_m), D.counts_sql(_data, _w, N))
    add(
        f"{_short}_counts_p2_uniform",
        _counts("p2", "uniform", method=_m, **({"extent": "none"} if _m in replay.POINT_METHODS else {})),
        D.counts_sql("p2", "uniform", N),
    )
add("ins_counts_u2", _counts("u2_1of8", "uniform", method="inserted"), D.counts_sql("u2_1of8", "uniform", N))
add("ins_counts_u2_whole", lambda s, p: _counts("u2", "uniform", method="inserted", shards=_insert_shards(D.boxes(s, p, "u2")))(s, p), D.counts_sql("u2", "uniform", N))
add("ins_counts_lake2", _counts("lake2", "datadist", method="inserted", cap=16), D.counts_sql("lake2", "datadist", N))


def _hits(spark, sf_dir):
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    return replay.found(b, q, d)


_HITS_SQL = f"SELECT CAST(q.qid AS BIGINT) AS qid, CAST(b.oid AS BIGINT) AS oid FROM {D.hits_sql('u2', 'uniform', N)} WHERE b.oid IS NOT NULL"
add("cbt_hits_u2_uniform", _hits, _HITS_SQL)
add("scan_hits_u2", lambda s, p: joins.scan_join(*_inputs(s, p, "u2", "uniform")).select("qid", "oid"), _HITS_SQL)
add("grid_join_hits_u2", lambda s, p: joins.grid_join(*_inputs(s, p, "u2", "uniform")).select("qid", "oid"), _HITS_SQL)


# -- the distributed index over a leaf store


def _jobs(n: int, data: str = "u2", workload: str = "uniform", **kw) -> Query:
    def run(spark, sf_dir):
        b, q, d = _inputs(spark, sf_dir, data, workload, n)
        index = CrackedBoxIndex.create(b, scratch(spark, "leaves"), d, **kw)
        answers = [(k, a.n_hits) for k, a in index.replay(q)]
        index.store.drop()
        return spark.createDataFrame(answers, "qid bigint, n_hits bigint")

    return run


add("cbt_jobs_counts_u2", _jobs(6, leaf_cap=1024), D.counts_sql("u2", "uniform", 6))
add("cbt_deferred_counts_u2", _jobs(4, leaf_cap=1024, shards=4, rewrite_budget=20_000), D.counts_sql("u2", "uniform", 4))
add("cbt_jobs_counts_trip3", _jobs(4, "trip3", leaf_cap=1024), D.counts_sql("trip3", "uniform", 4))
add("cbts_jobs_counts_u2", _jobs(8, leaf_cap=1024, stochastic=True, shards=2), D.counts_sql("u2", "uniform", 8))
add("cbts_jobs_counts_u2_sequential", _jobs(8, "u2", "sequential", leaf_cap=1024, stochastic=True), D.counts_sql("u2", "sequential", 8))


def _inserted(spark, sf_dir):
    """Answers when half of the objects arrive after half of the queries: the first half of the answers is of the first objects alone."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", 6)
    index = CrackedBoxIndex.create(b.where("oid % 2 = 0"), scratch(spark, "leaves"), d, leaf_cap=1024)
    answers = [(k, a.n_hits) for k, a in index.replay(q.where("qid < 3"))]
    index.insert(b.where("oid % 2 = 1"))
    answers += [(k, a.n_hits) for k, a in index.replay(q.where("qid >= 3"))]
    index.store.drop()
    return spark.createDataFrame(answers, "qid bigint, n_hits bigint")


add("cbt_insert_counts_u2", _inserted, f"SELECT q.qid, CAST(count(b.oid) AS BIGINT) AS n_hits FROM {D.hits_sql('u2', 'uniform', 6, ' AND (q.qid >= 3 OR b.oid % 2 = 0)')} GROUP BY q.qid")


def _store_hits(spark, sf_dir):
    """Objects of the second query, read back through the leaf store after the first one cracked it."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", 2)
    index = CrackedBoxIndex.create(b, scratch(spark, "leaves"), d, leaf_cap=1024)
    first, second = sorted(q.collect(), key=lambda r: r["qid"])
    index.count([first["x_lo"], first["y_lo"]], [first["x_hi"], first["y_hi"]])
    return index.hits([second["x_lo"], second["y_lo"]], [second["x_hi"], second["y_hi"]]).select("oid")


add("leafstore_hits_u2", _store_hits, f"SELECT CAST(b.oid AS BIGINT) AS oid FROM {D.hits_sql('u2', 'uniform', 2)} WHERE q.qid = 1 AND b.oid IS NOT NULL")


# -- the crack itself

_CODE = "(CASE WHEN x1 < x_lo THEN 1 WHEN x0 > x_hi THEN 2 ELSE 0 END + 3 * CASE WHEN y1 < y_lo THEN 1 WHEN y0 > y_hi THEN 2 ELSE 0 END)"
_FIRST = f"({D.DATASETS['u2'].sql('duckdb')}) b, (SELECT * FROM ({D.uniform('u2', 1, 'duckdb')}) w) q"


def _summary(spark, sf_dir, data="u2"):
    b, q, d = _inputs(spark, sf_dir, data, "uniform", 1)
    root = b.withColumn("leaf", F.lit(0).cast("long"))
    return mask.summarise(root, q.select(F.lit(0).cast("long").alias("leaf"), *[c for c in q.columns if c != "qid"]), d), q, d


add(
    "side_code_summary_u2",
    lambda s, p: _summary(s, p)[0].select("side_code", "n", *[F.round(c, 6).alias(c) for c in ("x0", "x1", "y0", "y1")]),
    f"""SELECT CAST(side_code AS INTEGER) AS side_code, CAST(count(*) AS BIGINT) AS n, round(min(x0), 6) AS x0, round(max(x1), 6) AS x1,
        round(min(y0), 6) AS y0, round(max(y1), 6) AS y1 FROM (SELECT b.*, {_CODE} AS side_code FROM {_FIRST}) t GROUP BY side_code""",
)
add(
    "grid_pieces_u2",
    lambda s, p: _summary(s, p)[0].select(F.when(F.col("side_code") == 0, 1).otherwise(0).alias("is_query"), "n"),
    f"SELECT CAST(side_code = 0 AS INTEGER) AS is_query, CAST(count(*) AS BIGINT) AS n FROM (SELECT {_CODE} AS side_code FROM {_FIRST}) t GROUP BY side_code",
)


def _first_crack(data: str, bounds: str) -> Query:
    """(piece, n, bounds) of the first query's crack of the root, by summary and replay."""
    def run(spark, sf_dir):
        summary, q, d = _summary(spark, sf_dir, data)
        groups = mask.groups_of(summary.collect(), d)  # at most 3^d rows
        r = q.first()
        lo, hi = [min(g.lo[i] for g in groups) for i in range(d)], [max(g.hi[i] for g in groups) for i in range(d)]
        p = cascade.plan(groups, lo, hi, [r[f"{c}_lo"] for c in D.AXES[:d]], [r[f"{c}_hi"] for c in D.AXES[:d]], 64, bounds)
        rows = [(k, x.n, *[round(v, 6) for i in range(d) for v in (x.lo[i], x.hi[i])]) for k, x in enumerate(p.pieces)]
        return spark.createDataFrame(rows, "piece int, n bigint, " + ", ".join(f"{c}{e} double" for c in D.AXES[:d] for e in (0, 1)))

    return run


def _golden(bounds: str) -> str:
    """The crack order x upper, y upper, x lower, y lower that the rules give for the first query on u2, as SQL."""
    lazy = bounds == "lazy"
    root = f"SELECT min(x0) AS rx0, max(x1) AS rx1, min(y0) AS ry0, max(y1) AS ry1 FROM ({D.DATASETS['u2'].sql('duckdb')}) b"
    pieces = f"""SELECT b.*, CASE WHEN x0 > x_hi THEN 0 WHEN y0 > y_hi THEN 1 WHEN x1 < x_lo THEN 2 WHEN y1 < y_lo THEN 3 ELSE 4 END AS piece FROM {_FIRST}"""
    agg = f"SELECT piece, count(*) AS n, min(x0) AS x0, max(x1) AS x1, min(y0) AS y0, max(y1) AS y1 FROM ({pieces}) t GROUP BY piece"
    if not lazy:
        return f"""SELECT CAST(piece AS INTEGER) AS piece, CAST(n AS BIGINT) AS n, round(x0, 6) AS x0, round(x1, 6) AS x1, round(y0, 6) AS y0, round(y1, 6) AS y1
                   FROM ({agg}) a"""
    after = lambda col, f, least: f"(SELECT {f}({col}) FROM ({agg}) z WHERE piece >= {least})"
    return f"""SELECT CAST(piece AS INTEGER) AS piece, CAST(n AS BIGINT) AS n,
      round(CASE WHEN piece IN (0, 2) THEN x0 WHEN piece = 1 THEN rx0 ELSE {after('x0', 'min', 3)} END, 6) AS x0,
      round(CASE WHEN piece IN (0, 2) THEN x1 ELSE {after('x1', 'max', 1)} END, 6) AS x1,
      round(CASE WHEN piece IN (1, 3) THEN y0 WHEN piece IN (0, 2) THEN ry0 ELSE {after('y0', 'min', 4)} END, 6) AS y0,
      round(CASE WHEN piece IN (1, 3) THEN y1 WHEN piece = 0 THEN ry1 ELSE {after('y1', 'max', 2)} END, 6) AS y1
      FROM ({agg}) a, ({root}) r"""


add("first_crack_lazy_bounds_u2", _first_crack("u2", "lazy"), _golden("lazy"))
add("first_crack_eager_bounds_u2", _first_crack("u2", "eager"), _golden("eager"))
add("first_crack_pieces_u3", _first_crack("u3", "lazy"))


def _codes_3(spark, sf_dir):
    """The side codes of the first query in three axes, which partition the objects."""
    summary, q, d = _summary(spark, sf_dir, "u3")
    return summary.select("side_code", "n")


_CODE3 = "(" + " + ".join(f"{3**i} * CASE WHEN {c}1 < {c}_lo THEN 1 WHEN {c}0 > {c}_hi THEN 2 ELSE 0 END" for i, c in enumerate("xyz")) + ")"
add("side_codes_u3", _codes_3, f"SELECT CAST({_CODE3} AS INTEGER) AS side_code, CAST(count(*) AS BIGINT) AS n FROM ({D.DATASETS['u3'].sql('duckdb')}) b, ({D.uniform('u3', 1, 'duckdb')}) q GROUP BY 1")
add("first_crack_total_u3", lambda s, p: _first_crack("u3", "lazy")(s, p).agg(F.sum("n").alias("n"), (F.max("piece") <= 6).alias("at_most_7")),
    f"SELECT CAST(count(*) AS BIGINT) AS n, true AS at_most_7 FROM ({D.DATASETS['u3'].sql('duckdb')}) b")
add(
    "overlap_topologies",
    lambda s, p: _topologies(s, p),
    f"""SELECT CAST(((x0 < x_lo AND x_lo <= x1)::INT + 2 * (x0 <= x_hi AND x_hi < x1)::INT
          + 4 * ((y0 < y_lo AND y_lo <= y1)::INT + 2 * (y0 <= y_hi AND y_hi < y1)::INT)) AS INTEGER) AS topology, CAST(count(*) AS BIGINT) AS n
        FROM {D.hits_sql('u2', 'uniform', N)} WHERE b.oid IS NOT NULL GROUP BY 1""",
)


def _topologies(spark, sf_dir):
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    return joins.scan_join(b, q, d).groupBy(predicates.topology(d).alias("topology")).agg(F.count(F.lit(1)).alias("n"))


#: The query of the three-axis example, in a root of 10 x 10 x 20.
_WORKED = ((3.0, 6.0), (5.0, 7.0), (8.0, 15.0))


def _worked_boxes(dialect: str) -> str:
    """A unit box for each line item, in a cell of the root by its key."""
    h = D.mixed(f"SELECT {D._LINE_IDS} FROM {D.table('lineitem', dialect)}", D._line_seed, (1, 2, 3))
    cells = ", ".join(f"CAST(floor({side}e0 * u{k}) AS DOUBLE) AS {c}0" for c, k, side in (("x", 1, 10), ("y", 2, 10), ("z", 3, 20)))
    return f"SELECT x0, x0 + 1e0 AS x1, y0, y0 + 1e0 AS y1, z0, z0 + 1e0 AS z1 FROM (SELECT {cells} FROM ({h}) h) c"


def _worked(spark, sf_dir):
    """The order of faces in the three-axis example, and how many boxes of the line items leave at each."""
    q = spark.createDataFrame([(0, *[v for side in _WORKED for v in side])], "leaf long, " + ", ".join(f"{c}_{e} double" for c in "xyz" for e in ("lo", "hi")))
    summary = mask.summarise(D._run(spark, sf_dir, _worked_boxes("spark")).withColumn("leaf", F.lit(0).cast("long")), q, 3)
    groups = mask.groups_of(summary.collect(), 3)  # at most 3^d rows
    p = cascade.plan(groups, [0, 0, 0], [10, 10, 20], [s[0] for s in _WORKED], [s[1] for s in _WORKED], 1)
    return spark.createDataFrame([(n, "xyz"[a], f, left) for n, (a, f, left) in enumerate(p.steps)], "step int, axis string, face string, n long")


#: The faces in the example's order; a box leaves at the first one that it is wholly beyond.
_WORKED_STEPS = (("z", "lo", "z1 < 8"), ("z", "hi", "z0 > 15"), ("x", "hi", "x0 > 6"), ("y", "lo", "y1 < 5"), ("x", "lo", "x1 < 3"), ("y", "hi", "y0 > 7"))
add(
    "worked_example_3d",
    _worked,
    f"""SELECT CAST(s.step AS INTEGER) AS step, s.axis, s.face, CAST(count(t.step) AS BIGINT) AS n
        FROM (VALUES {', '.join(f"({k}, '{a}', '{f}')" for k, (a, f, _) in enumerate(_WORKED_STEPS))}) AS s(step, axis, face)
        LEFT JOIN (SELECT CASE {' '.join(f'WHEN {beyond} THEN {k}' for k, (_, _, beyond) in enumerate(_WORKED_STEPS))} END AS step FROM ({_worked_boxes('duckdb')}) b) t ON s.step = t.step
        GROUP BY 1, 2, 3""",
)


# -- static packing in Spark

_STR_SQL = f"""
WITH b AS (SELECT *, (x0 + x1) / 2 AS cx, (y0 + y1) / 2 AS cy FROM ({D.DATASETS['u2'].sql('duckdb')}) u),
k AS (SELECT CAST(ceil(sqrt(ceil(count(*) / 16.0))) AS BIGINT) AS s FROM b),
r AS (SELECT b.*, (row_number() OVER (ORDER BY cx, oid) - 1) // (SELECT s * 16 FROM k) AS slab FROM b),
t AS (SELECT r.*, slab * (SELECT s FROM k) + (row_number() OVER (PARTITION BY slab ORDER BY cy, oid) - 1) // 16 AS leaf FROM r)
"""


def _tiled(spark, sf_dir):
    return packed.leaves_of(D.boxes(spark, sf_dir, "u2"), 2)


add(
    "str_leaves_u2",
    lambda s, p: packed.directory(_tiled(s, p), 2).select("leaf", "n", *[F.round(c, 6).alias(c) for c in ("x0", "x1", "y0", "y1")]),
    _STR_SQL + "SELECT CAST(leaf AS BIGINT) AS leaf, CAST(count(*) AS BIGINT) AS n, round(min(x0), 6) AS x0, round(max(x1), 6) AS x1, round(min(y0), 6) AS y0, round(max(y1), 6) AS y1 FROM t GROUP BY leaf",
)
add(
    "str_nodes_u2",
    lambda s, p: packed.levels(packed.directory(_tiled(s, p), 2), 2)[0].select("node", "n", F.round("x0", 6).alias("x0"), F.round("y1", 6).alias("y1")),
    _STR_SQL + "SELECT CAST(leaf // 16 AS BIGINT) AS node, CAST(count(DISTINCT leaf) AS BIGINT) AS n, round(min(x0), 6) AS x0, round(max(y1), 6) AS y1 FROM t GROUP BY leaf // 16",
)


def _str_counts(spark, sf_dir):
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    tiled = packed.leaves_of(b, d)
    return packed.counts(tiled, packed.directory(tiled, d), q, d)


add("str_counts_u2", _str_counts, D.counts_sql("u2", "uniform", N))


add("str_overlaps_u2", lambda s, p: joins.leaf_overlaps(packed.directory(_tiled(s, p), 2), 2).select("a", "b", F.round("common", 6).alias("common")),
    _STR_SQL + """, l AS (SELECT leaf, min(x0) AS x0, max(x1) AS x1, min(y0) AS y0, max(y1) AS y1 FROM t GROUP BY leaf)
    SELECT CAST(a.leaf AS BIGINT) AS a, CAST(b.leaf AS BIGINT) AS b, round((least(a.x1, b.x1) - greatest(a.x0, b.x0)) * (least(a.y1, b.y1) - greatest(a.y0, b.y0)), 6) AS common
    FROM l a JOIN l b ON a.leaf < b.leaf AND a.x0 <= b.x1 AND a.x1 >= b.x0 AND a.y0 <= b.y1 AND a.y1 >= b.y0""")


def _str_counts_3(spark, sf_dir):
    b, q, d = _inputs(spark, sf_dir, "u3", "uniform")
    tiled = packed.leaves_of(b, d)
    return packed.counts(tiled, packed.directory(tiled, d), q, d)


add("str_counts_u3", _str_counts_3, D.counts_sql("u3", "uniform", N))


def _extension(spark, sf_dir):
    """Candidates by lower corner in stretched windows, hits, and false hits."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    wide = predicates.extend_window(q.withColumns({f"q_{c}": F.col(f"{c}_lo") for c in "xy"}), predicates.max_extents(b, d), d)
    j = b.join(joins.broadcast_checked(wide), (F.col("x0") >= F.col("x_lo")) & (F.col("x0") <= F.col("x_hi")) & (F.col("y0") >= F.col("y_lo")) & (F.col("y0") <= F.col("y_hi")))
    hit = (F.col("x1") >= F.col("q_x")) & (F.col("y1") >= F.col("q_y"))
    return j.agg(F.count(F.lit(1)).alias("candidates"), F.sum(hit.cast("long")).alias("hits"), F.sum((~hit).cast("long")).alias("false_hits"))


add(
    "window_extension_false_hits_u2",
    _extension,
    f"""WITH b AS ({D.DATASETS['u2'].sql('duckdb')}), q AS ({D.uniform('u2', N, 'duckdb')}), e AS (SELECT max(x1 - x0) AS ex, max(y1 - y0) AS ey FROM b)
        SELECT CAST(count(*) AS BIGINT) AS candidates, CAST(sum((x1 >= x_lo AND y1 >= y_lo)::INT) AS BIGINT) AS hits,
               CAST(sum((NOT (x1 >= x_lo AND y1 >= y_lo))::INT) AS BIGINT) AS false_hits
        FROM b, q, e WHERE x0 >= x_lo - ex AND x0 <= x_hi AND y0 >= y_lo - ey AND y0 <= y_hi""",
)


# -- measures

#: Shards of the uniform boxes where a tree is built by insertion; the forms beside it have the same ones.
INSERT_SHARDS = 8


def _insert_shards(boxes: DataFrame) -> int:
    """INSERT_SHARDS, or more where these would hold over SHARD_ROWS boxes each."""
    return max(INSERT_SHARDS, -(-boxes.count() // replay.SHARD_ROWS))


def _union(rows):
    out = None
    for r in rows:
        out = r if out is None else out.unionByName(r)
    return out


def _total_sql(label: str, value: str, data: str, workload: str, n: int) -> str:
    """A row of a label and the hits of a whole workload, by brute force."""
    return f"SELECT '{value}' AS {label}, '{data}' AS data, CAST(sum(n_hits) AS BIGINT) AS n_hits FROM ({D.counts_sql(data, workload, n)}) t"


def _hits_of(query: Query, label: str, data: str | None = None) -> Query:
    """The part of a measure that SQL can check: the label of each row, and its hits."""
    def run(spark, sf_dir):
        rows = query(spark, sf_dir)
        return rows.select(F.col(label).cast("string").alias(label), F.lit(data).alias("data") if data else F.col("data"), "n_hits")

    return run


def _work(spark, sf_dir, data="u2", workload="uniform", n=N, **kw):
    b, q, d = _inputs(spark, sf_dir, data, workload, n)
    return replay.totals(q, replay.replay(b, q, d, **kw))


_HIT_ROWS = D.counts_sql("u2", "uniform", N)
add(
    "cumulative_hits_u2",
    lambda s, p: replay.cumulative(_work(s, p), "n_hits").select("qid", F.col("total").cast("long").alias("total")),
    f"SELECT CAST(qid AS BIGINT) AS qid, CAST(sum(n_hits) OVER (ORDER BY qid) AS BIGINT) AS total FROM ({_HIT_ROWS}) t",
)
add(
    "moving_average_hits_u2",
    lambda s, p: replay.moving_average(_work(s, p), "n_hits", 10).select("qid", F.round("average", 4).alias("average")),
    f"SELECT CAST(qid AS BIGINT) AS qid, round(avg(n_hits) OVER (ORDER BY qid ROWS BETWEEN 9 PRECEDING AND CURRENT ROW), 4) AS average FROM ({_HIT_ROWS}) t",
)
add("cumulative_work_u2", lambda s, p: replay.cumulative(_work(s, p).withColumn("work", F.col("scanned") + F.col("moved")), "work"))
add("breakdown_u2", lambda s, p: replay.breakdown(_work(s, p)))
# Counts of nodes after each query are those of one tree over all boxes.
add("convergence_u2", lambda s, p: replay.convergence(_work(s, p, n=1000, stochastic=True, shards=1)))
add("space_usage_u2", lambda s, p: _work(s, p, n=LONG, shards=1).select("qid", "regular", "irregular", "internal"))
add("space_usage_cap1024_u2", lambda s, p: _work(s, p, n=ALL, shards=1, leaf_cap=1024).select("qid", "regular", "irregular", "internal"))
add("leaf_directory_u2", lambda s, p: replay.final_leaves(*_inputs(s, p, "u2", "uniform")).select("shard", "leaf", "kind", "n", "tight", "covers"))
add("index_quality_u2", lambda s, p: replay.quality(*_inputs(s, p, "u2", "uniform")))

ALL_METHODS = (
    ("cbt", {}), ("cbts", {"stochastic": True}), ("slicer", {"method": "slicer"}), ("kd_adaptive", {"method": "kd_adaptive"}),
    ("kd_progressive", {"method": "kd_progressive"}), ("kd_greedy", {"method": "kd_greedy"}), ("packed", {"method": "packed"}),
)


def _breakdowns(spark, sf_dir):
    """Seconds of adaptation, search and scan of every method over a thousand queries."""
    return _union(replay.breakdown(_work(spark, sf_dir, n=ALL, **kw)).withColumn("method", F.lit(m)) for m, kw in ALL_METHODS)


add("breakdown_methods_u2", _breakdowns)


def _spaces(spark, sf_dir):
    """Nodes and bytes of every method's index after a thousand queries, the insertion-built tree included."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", ALL)
    forms = (*ALL_METHODS, ("cbt_cap1024", {"leaf_cap": 1024}), ("inserted", {"method": "inserted"}))
    shards = _insert_shards(b)
    out = []
    for m, kw in forms:
        last = replay.replay(b, q, d, shards=shards, **kw).groupBy("shard").agg(F.max_by(F.col("regular") + F.col("irregular") + F.col("internal"), "seq").alias("nodes"), F.max("bytes").alias("bytes"))
        out.append(last.agg(F.sum("nodes").alias("nodes"), F.sum("bytes").alias("bytes")).withColumn("method", F.lit(m)))
    return _union(out)


add("space_methods_u2", _spaces)


def _against_static(spark, sf_dir):
    """For each static tree: its build seconds; the query from which the cracked tree's mean over 100 queries stays below the
    static tree's; whether a thousand sequential queries of the stochastic variant take less than the build."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", ALL)
    walk = D.queries(spark, sf_dir, "sequential", "u2", ALL)
    seconds = F.col("adapt_s") + F.col("search_s") + F.col("scan_s")
    shards = _insert_shards(b)

    def run(queries, **kw):
        rows = replay.kept(replay.replay(b, queries, d, shards=shards, **kw))  # several measures of one run
        return replay.totals(queries, rows).withColumn("seconds", seconds), rows

    def smooth(rows):
        return replay.moving_average(rows, "seconds", 100)

    mine, _ = run(q)
    walked, _ = run(walk, stochastic=True)
    out = []
    for m in ("packed", "inserted"):
        theirs, rows = run(q, method=m)
        built = rows.groupBy("shard").agg(F.max("build_s").alias("s")).agg(F.sum("s").alias("build_s"))
        point = replay.overtakes(smooth(mine), smooth(theirs), "average").select(F.col("qid").alias("overtakes_at"))
        total = walked.agg(F.sum("seconds").alias("sequential_s"))
        row = built.join(F.broadcast(point)).join(F.broadcast(total))  # one row each
        out.append(row.select(F.lit(m).alias("method"), "build_s", "overtakes_at", "sequential_s", (F.col("sequential_s") < F.col("build_s")).alias("sequential_within_build")))
    return _union(out)


add("against_static_trees_u2", _against_static)


def _cumulated(spark, sf_dir):
    """Seconds up to each query of the cracked tree and of the packed tree, whose line starts at its build."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", ALL)
    out = []
    for m in ("cbt", "packed"):
        rows = replay.replay(b, q, d, method=m)
        built = rows.groupBy("shard").agg(F.max("build_s").alias("s")).agg(F.sum("s")).first()[0] or 0.0
        total = replay.totals(q, rows).withColumn("seconds", F.col("adapt_s") + F.col("search_s") + F.col("scan_s"))
        out.append(replay.cumulative(total, "seconds", built if m == "packed" else 0.0).withColumn("method", F.lit(m)))
    return _union(out)


add("cumulative_seconds_u2", _cumulated)


def _leaf_totals(spark, sf_dir):
    """The leaves partition the objects: their counts add up to the table, and every box covers its objects."""
    leaves = replay.final_leaves(*_inputs(spark, sf_dir, "u2", "uniform"))
    return leaves.agg(F.sum("n").alias("n"), F.min(F.col("covers").cast("int")).alias("covers"))


def _directory_kinds(spark, sf_dir):
    """Regular leaves hold at most the capacity, irregular ones more; regular ones are tight."""
    leaves = replay.final_leaves(*_inputs(spark, sf_dir, "u2", "uniform"))
    regular = F.col("kind") == "regular"
    return leaves.agg(F.sum("n").alias("n"), F.min((regular == (F.col("n") <= 64)).cast("int")).alias("by_size"), F.min((~regular | F.col("tight")).cast("int")).alias("tight"))


add("leaf_directory_rules_u2", _directory_kinds, f"SELECT CAST(count(*) AS BIGINT) AS n, 1 AS by_size, 1 AS tight FROM ({D.DATASETS['u2'].sql('duckdb')}) b")
add("leaf_totals_u2", _leaf_totals, f"SELECT CAST(count(*) AS BIGINT) AS n, 1 AS covers FROM ({D.DATASETS['u2'].sql('duckdb')}) b")


def _overtake(spark, sf_dir):
    """From which query on the cracked tree touches fewer objects than the adaptive KD-tree."""
    work = lambda **kw: _work(spark, sf_dir, n=1000, **kw).withColumn("work", F.col("scanned") + F.col("moved"))
    return replay.overtakes(work(), work(method="kd_adaptive"), "work")


add("overtake_point", _overtake)


def _speedup(spark, sf_dir):
    work = lambda **kw: _work(spark, sf_dir, **kw).withColumn("work", F.col("scanned") + F.col("moved"))
    mine = work()
    out = None
    for m in ("slicer", "kd_adaptive", "kd_progressive", "kd_greedy"):
        row = replay.speedup(mine, work(method=m), "work").select(F.lit(m).alias("method"), F.round("speedup", 3).alias("speedup"))
        out = row if out is None else out.unionByName(row)
    return out


add("speedup_u2", _speedup)


def _grid(spark, sf_dir, n=N):
    """Total work of each leaf capacity and fan-out."""
    out = None
    for cap in (16, 64, 256, 1024, 4096):
        for fan in (4, 8, 16, 32):
            row = _work(spark, sf_dir, n=n, leaf_cap=cap, fan_max=fan).agg(*[F.sum(c).alias(c) for c in ("n_hits", "scanned", "moved", "nodes")])
            row = row.select(F.lit(cap).alias("leaf_cap"), F.lit(fan).alias("fan_max"), "n_hits", "scanned", "moved", "nodes")
            out = row if out is None else out.unionByName(row)
    return out


add("param_grid_u2", lambda s, p: _grid(s, p, ALL))
add("param_grid_hits_u2", lambda s, p: _grid(s, p).select("leaf_cap", "fan_max", "n_hits"),
    f"SELECT CAST(c AS INTEGER) AS leaf_cap, CAST(f AS INTEGER) AS fan_max, n FROM (SELECT CAST(sum(n_hits) AS BIGINT) AS n FROM ({_HIT_ROWS}) t) h, (SELECT unnest([16, 64, 256, 1024, 4096]) AS c) a, (SELECT unnest([4, 8, 16, 32]) AS f) b".replace(" n FROM (SELECT CAST", " n AS n_hits FROM (SELECT CAST"))


def _sequential(spark, sf_dir):
    """Objects moved over sequential queries, without and with the extra random cracks."""
    parts = [
        _work(spark, sf_dir, "u2", "sequential", ALL, stochastic=st).agg(F.sum("moved").alias("moved"), F.sum("cracks").alias("cracks"), F.sum("n_hits").alias("n_hits")).withColumn("stochastic", F.lit(st))
        for st in (False, True)
    ]
    return parts[0].unionByName(parts[1])


add("sequential_stochastic_u2", _sequential)
add("sequential_hits_u2", _hits_of(_sequential, "stochastic", "u2"), " UNION ALL ".join(_total_sql("stochastic", v, "u2", "sequential", ALL) for v in ("false", "true")))


def _ablation(spark, sf_dir):
    """Work of each variant of the method on three data sets."""
    out = None
    for data in ("u2", "thin2", "band2"):
        for name, kw in (("default", {}), ("grid", {"pieces": "grid"}), ("dynamic", {"storage": "dynamic"}), ("eager", {"bounds": "eager"}), ("stochastic", {"stochastic": True})):
            row = _work(spark, sf_dir, data, "uniform", **kw).agg(*[F.sum(c).alias(c) for c in ("n_hits", "scanned", "moved", "cracks", "bound_updates")])
            row = row.select(F.lit(data).alias("data"), F.lit(name).alias("variant"), "n_hits", "scanned", "moved", "cracks", "bound_updates")
            out = row if out is None else out.unionByName(row)
    return out


add("ablation_variants", _ablation)
add("ablation_hits", _hits_of(_ablation, "variant"), " UNION ALL ".join(_total_sql("variant", v, x, "uniform", N) for x in ("u2", "thin2", "band2") for v in ("default", "grid", "dynamic", "eager", "stochastic")))



_PARTS = ("u2_1of8", "u2_2of8", "u2_4of8", "u2")


def _scalability(spark, sf_dir, n=ALL):
    """Work and seconds of every method on an eighth, a quarter, a half and all of the uniform boxes."""
    return _union(
        _work(spark, sf_dir, data, "uniform", n=n, **kw).agg(*[F.sum(c).alias(c) for c in ("n_hits", "scanned", "moved")], F.sum(F.col("adapt_s") + F.col("search_s") + F.col("scan_s")).alias("seconds"))
        .select(F.lit(data).alias("data"), F.lit(m).alias("method"), "n_hits", "scanned", "moved", "seconds")
        for data in _PARTS for m, kw in ALL_METHODS
    )


add("scalability_work", _scalability)
add("scalability_hits", _hits_of(lambda s, p: _scalability(s, p, N), "method"), " UNION ALL ".join(_total_sql("method", m, x, "uniform", N) for x in _PARTS for m, _ in ALL_METHODS))


def _tree_forms(spark, sf_dir):
    """The cracked tree and its stochastic variant, with leaves of 16 and of 64, against both static trees: nodes visited and
    objects scanned."""
    forms = (("cracked_cap16", {"leaf_cap": 16}), ("cracked_cap64", {}), ("stochastic_cap16", {"leaf_cap": 16, "stochastic": True}), ("stochastic_cap64", {"stochastic": True}), ("packed", {"method": "packed"}), ("inserted", {"method": "inserted"}))
    shards = _insert_shards(D.boxes(spark, sf_dir, "u2"))
    return _union(
        _work(spark, sf_dir, "u2", "uniform", shards=shards, **kw).agg(*[F.sum(c).alias(c) for c in ("n_hits", "nodes", "scanned", "moved")]).withColumn("form", F.lit(name))
        for name, kw in forms
    )


add("tree_forms_u2", _tree_forms)
add("tree_forms_hits_u2", _hits_of(_tree_forms, "form", "u2"), " UNION ALL ".join(_total_sql("form", f, "u2", "uniform", N) for f in ("cracked_cap16", "cracked_cap64", "stochastic_cap16", "stochastic_cap64", "packed", "inserted")))


def _build_times(spark, sf_dir):
    """Seconds before the first query, and index bytes, of each method, summed over its shards."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    shards = _insert_shards(b)
    return _union(
        replay.replay(b, q, d, method=m, shards=shards).groupBy("shard").agg(F.max("build_s").alias("build_s"), F.max("bytes").alias("bytes"))
        .agg(F.sum("build_s").alias("build_s"), F.sum("bytes").alias("bytes")).withColumn("method", F.lit(m))
        for m in ("cbt", "packed", "inserted")
    )


add("build_times_u2", _build_times)


def _mean_times(spark, sf_dir):
    """Seconds of each query, mean of ten runs, with the moving average over ten queries."""
    runs = _union(_work(spark, sf_dir, n=1000).withColumn("run", F.lit(k)) for k in range(10))
    mean = replay.time_per_query(runs)
    return mean.join(replay.moving_average(mean, "seconds", 10), "qid")


add("time_per_query_u2", _mean_times)

# -- operators around the methods

_U2Q = "({})".format(D.uniform("u2", N, "duckdb"))
_U2 = "({})".format(D.DATASETS["u2"].sql("duckdb"))
_MEET = "b.x0 <= q.x_hi AND b.x1 >= q.x_lo AND b.y0 <= q.y_hi AND b.y1 >= q.y_lo"
add("semi_touched_objects", lambda s, p: joins.touched(*_inputs(s, p, "u2", "uniform")).select("oid"),
    f"SELECT CAST(oid AS BIGINT) AS oid FROM {_U2} b WHERE EXISTS (SELECT 1 FROM {_U2Q} q WHERE {_MEET})")
add("anti_untouched_objects", lambda s, p: joins.untouched(*_inputs(s, p, "u2", "uniform")).select("oid"),
    f"SELECT CAST(oid AS BIGINT) AS oid FROM {_U2} b WHERE NOT EXISTS (SELECT 1 FROM {_U2Q} q WHERE {_MEET})")
add("topk_hot_queries", lambda s, p: joins.busiest(_work(s, p).select("qid", "n_hits"), 10),
    f"SELECT CAST(qid AS BIGINT) AS qid, n_hits FROM ({_HIT_ROWS}) t ORDER BY n_hits DESC, qid LIMIT 10")
add("grid_histogram_u2", lambda s, p: joins.histogram(D.boxes(s, p, "u2"), 20, 0.0, 10.0),
    f"SELECT CAST(floor(x0 * 20 / 10.0) AS BIGINT) AS gx, CAST(floor(y0 * 20 / 10.0) AS BIGINT) AS gy, CAST(count(*) AS BIGINT) AS n FROM {_U2} b GROUP BY 1, 2")


def _agreement(spark, sf_dir):
    """Rows on which any two methods differ: none."""
    b, q, d = _inputs(spark, sf_dir, "u2", "uniform")
    base = joins.scan_counts(b, q, d)
    out = None
    for m in ("cbt", "slicer", "kd_adaptive", "kd_progressive", "kd_greedy", "packed"):
        diff = joins.same_answers(base, replay.counts(b, q, d, method=m)).withColumn("method", F.lit(m))
        out = diff if out is None else out.unionByName(diff)
    return out.agg(F.count(F.lit(1)).alias("differences"))


add("set_ops_results", _agreement, "SELECT CAST(0 AS BIGINT) AS differences")


def _metrics(spark, sf_dir):
    out = None
    for data, w in (("u2", "uniform"), ("u2", "clustered"), ("thin2", "uniform")):
        r = _work(spark, sf_dir, data, w).select(F.lit(data).alias("data"), F.lit(w).alias("workload"), "n_hits")
        out = r if out is None else out.unionByName(r)
    return out


_METRICS_SQL = " UNION ALL ".join(f"SELECT '{x}' AS data, '{w}' AS workload, n_hits FROM ({D.counts_sql(x, w, N)}) t" for x, w in (("u2", "uniform"), ("u2", "clustered"), ("thin2", "uniform")))
for _g in ("rollup", "cube"):
    add(f"{_g}_metrics", lambda s, p, g=_g: getattr(_metrics(s, p), g)("data", "workload").agg(F.sum("n_hits").alias("n_hits")),
        f"SELECT data, workload, CAST(sum(n_hits) AS BIGINT) AS n_hits FROM ({_METRICS_SQL}) m GROUP BY {_g.upper()} (data, workload)")
add("pivot_metrics", lambda s, p: _metrics(s, p).groupBy("data").pivot("workload", ["uniform", "clustered"]).agg(F.sum("n_hits")).na.fill(0),
    f"SELECT data, CAST(coalesce(sum(n_hits) FILTER (workload = 'uniform'), 0) AS BIGINT) AS uniform, CAST(coalesce(sum(n_hits) FILTER (workload = 'clustered'), 0) AS BIGINT) AS clustered FROM ({_METRICS_SQL}) m GROUP BY data")


def _median(spark, sf_dir):
    """How far the middle of three hashed lower corners is from the true median, by grid column."""
    b = D.boxes(spark, sf_dir, "u2").withColumn("g", F.floor("x0").cast("long"))
    h = lambda k: F.expr(f"(oid * {k} + 7919) % 1000003")
    draws = [F.min_by("y0", F.struct(h(k), "oid")).alias(f"s{i}") for i, k in enumerate((48271, 69621, 16807))]
    a = b.groupBy("g").agg(F.median("y0").alias("m"), *draws)
    return a.select("g", F.round("m", 6).alias("median"), F.round(F.expr("array_sort(array(s0, s1, s2))[1]"), 6).alias("mediocre"))


add("median_vs_mediocre_u2", _median, f"""
SELECT g, round(m, 6) AS median, round(list_sort([s0, s1, s2])[2], 6) AS mediocre FROM (
  SELECT CAST(floor(x0) AS BIGINT) AS g, median(y0) AS m, {", ".join(f"arg_min(y0, ((oid * {k} + 7919) % 1000003) * 100000000000 + oid) AS s{i}" for i, k in enumerate((48271, 69621, 16807)))}
  FROM {_U2} b GROUP BY 1) t""")
add("interval_join_trip3",
    lambda s, p: joins.interval_join(D.boxes(s, p, "trip3"), s.range(200).select("id", (F.col("id") * 13000.0).alias("t")), "z", "t", 50_000.0).groupBy("id").agg(F.count(F.lit(1)).alias("n")),
    f"SELECT CAST(r.range AS BIGINT) AS id, CAST(count(*) AS BIGINT) AS n FROM range(200) r JOIN ({D.DATASETS['trip3'].sql('duckdb')}) b ON b.z0 <= r.range * 13000.0 AND b.z1 >= r.range * 13000.0 GROUP BY 1")


def _events(spark, sf_dir):
    return D._run(spark, sf_dir, f"SELECT event_id, user_id, value, {D._micros('ts', 'spark')} AS t FROM {{events}}")


add("asof_epoch_join",
    lambda s, p: joins.as_of(s.range(1, 40).select(F.col("id").alias("user_id"), F.lit(1710000000000000).alias("t")), _events(s, p).select("user_id", "t", F.col("event_id").alias("epoch")), "user_id", "t", "epoch").select("user_id", "epoch"),
    "SELECT CAST(r.range AS BIGINT) AS user_id, CAST(max_by(e.event_id, (epoch_us(e.ts), e.event_id)) AS BIGINT) AS epoch FROM range(1, 40) r LEFT JOIN events e ON e.user_id = r.range AND epoch_us(e.ts) <= 1710000000000000 GROUP BY 1")


add("asof_epoch_join_all",
    lambda s, p: joins.as_of(_events(s, p).select("user_id").distinct().withColumn("t", F.lit(1710000000000000)), _events(s, p).select("user_id", "t", F.col("event_id").alias("epoch")), "user_id", "t", "epoch").select("user_id", "epoch"),
    "SELECT CAST(u.user_id AS BIGINT) AS user_id, CAST(max_by(e.event_id, (epoch_us(e.ts), e.event_id)) AS BIGINT) AS epoch FROM (SELECT DISTINCT user_id FROM events) u LEFT JOIN events e ON e.user_id = u.user_id AND epoch_us(e.ts) <= 1710000000000000 GROUP BY 1")


def _windows(spark, sf_dir, width: int, step: int):
    """Queries that events pose, by windows of time: number and distinct users."""
    e = _events(spark, sf_dir).select("user_id", F.explode(F.sequence(F.lit(0), F.lit(width // step - 1))).alias("k"), "t")
    start = (F.floor(F.col("t") / (step * 1_000_000)) - F.col("k")) * step
    return e.groupBy(start.cast("long").alias("start")).agg(F.count(F.lit(1)).alias("queries"), F.countDistinct("user_id").alias("users"))


for _name, _width, _step in (("tumbling_queries", 86400, 86400), ("sliding_queries", 86400, 21600)):
    add(_name, lambda s, p, w=_width, k=_step: _windows(s, p, w, k),
        f"SELECT CAST((epoch_us(ts) // {_step * 1_000_000} - k) * {_step} AS BIGINT) AS start, CAST(count(*) AS BIGINT) AS queries, CAST(count(DISTINCT user_id) AS BIGINT) AS users FROM events, (SELECT unnest(range(0, {_width // _step})) AS k) o GROUP BY 1")


def _sessions(spark, sf_dir):
    """Bursts of one user's events with gaps of at most half a day."""
    w = Window.partitionBy("user_id").orderBy("t", "event_id")
    e = _events(spark, sf_dir).withColumn("new", (F.col("t") - F.lag("t").over(w) > 43_200_000_000).cast("int"))
    e = e.withColumn("s", F.sum(F.coalesce("new", F.lit(0))).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return e.groupBy("user_id", "s").agg(F.count(F.lit(1)).alias("n")).groupBy("n").agg(F.count(F.lit(1)).alias("sessions"))


add("session_windows_queries", _sessions, """
SELECT CAST(n AS BIGINT) AS n, CAST(count(*) AS BIGINT) AS sessions FROM (SELECT user_id, s, count(*) AS n FROM (
  SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (
    SELECT *, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) > 43200000000 THEN 1 ELSE 0 END AS new FROM events) a) b
  GROUP BY user_id, s) c GROUP BY n""")


def _stream(spark, sf_dir):
    """Six queries that arrive as files of a stream; their answers come from the index that they crack."""
    from boxcrack.streaming import replay as streaming

    b, q, d = _inputs(spark, sf_dir, "u2", "uniform", 6)
    base = scratch(spark, "stream")
    rows = q.withColumn("ts", F.timestamp_seconds(F.col("qid") * 60 + 1_700_000_000))
    rows.write.parquet(f"{base}/in")
    index = CrackedBoxIndex.create(b, f"{base}/leaves", d, leaf_cap=1024)
    s = streaming.start(index, spark.readStream.schema(rows.schema).parquet(f"{base}/in"), f"{base}/out", f"{base}/state")
    s.awaitTermination()
    return spark.read.parquet(f"{base}/out").select("qid", "n_hits")


add("stream_replay_counts", _stream, D.counts_sql("u2", "uniform", 6))

#: Queries that events pose: a window around the event's value on the first axis, all of the second; the first event of each type.
_EVENT_QUERIES = "SELECT event_id AS qid, CAST(ts AS TIMESTAMP) AS ts, value % 10 AS x_lo, value % 10 + 0.1e0 AS x_hi, CAST(NULL AS DOUBLE) AS y_lo, CAST(NULL AS DOUBLE) AS y_hi FROM {events} WHERE event_id IN (SELECT min(event_id) FROM {events} GROUP BY event_type)"


def _event_stream(spark, sf_dir):
    """The first event of each type poses a query; they arrive in two files, the earlier half last, so those come late."""
    from boxcrack.streaming import replay as streaming

    b = D.boxes(spark, sf_dir, "u2")
    q = D._run(spark, sf_dir, _EVENT_QUERIES).cache()
    at = F.unix_micros("ts")
    middle = q.agg(F.percentile_approx(at, 0.5).alias("m")).first()["m"]
    base = scratch(spark, "events")
    index = CrackedBoxIndex.create(b, f"{base}/leaves", 2, leaf_cap=1024)
    for k, part in enumerate((q.where(at > middle), q.where(at <= middle))):
        part.coalesce(1).write.parquet(f"{base}/in/part={k}")
    stream = spark.readStream.schema(q.schema).option("maxFilesPerTrigger", 1).option("basePath", f"{base}/in").parquet(f"{base}/in/part=*")
    streaming.start(index, stream.select(*q.columns), f"{base}/out", f"{base}/state", lateness=0.0).awaitTermination()
    return spark.read.parquet(f"{base}/out").select("qid", "n_hits")


add("stream_events_counts", _event_stream, f"""SELECT CAST(q.qid AS BIGINT) AS qid, CAST(count(b.oid) AS BIGINT) AS n_hits
    FROM ({_EVENT_QUERIES.format(events='events')}) q LEFT JOIN {_U2} b ON b.x0 <= q.x_hi AND b.x1 >= q.x_lo GROUP BY q.qid""")


def entry(spark: SparkSession) -> DataFrame:
    """Flagship: the cracked tree's answers, with the pieces that each query left behind."""
    b, q, d = _inputs(spark, "/root/testdata/sf0.001", "u2", "uniform", 20)
    return replay.totals(q, replay.replay(b, q, d)).select("qid", "n_hits", (F.col("regular") + F.col("irregular")).alias("leaves"))


