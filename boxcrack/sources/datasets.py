"""Box data sets and query workloads over the given tables, as SQL that Spark and DuckDB read alike.

Every text takes a dialect: "spark" leaves table names in braces, for spark.sql with frames as arguments; "duckdb" has
plain names. Values come from an integer mixer below 2^63, so both engines draw the same numbers.
"""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

# Fixed values of the mixer.
_M = 2147483647
_LINE_KEY = (("l_orderkey", 7919, 2), ("l_partkey", 104729, 6), ("l_suppkey", 1299709, 10), ("l_linenumber", 15485863, 14))
DOMAIN = 10.0
AXES = "xyzuvwst"

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings")


def table(name: str, dialect: str) -> str:
    return "{" + name + "}" if dialect == "spark" else name


def mixed(inner: str, seed: Callable[[int], str], slots) -> str:
    """inner with a uniform number u1, u2, ... in (0, 1) for each slot; seed: the first residue of a slot, as SQL."""
    step0 = ", ".join(f"{seed(k)} AS s{k}" for k in slots)
    step1 = ", ".join(f"(s{k} * s{k} + {12345 + k}) % {_M} AS p{k}" for k in slots)
    step2 = ", ".join(f"(p{k} * 48271) % {_M} AS q{k}" for k in slots)
    step3 = ", ".join(f"(q{k} * q{k} + {777 + k}) % {_M} AS r{k}" for k in slots)
    step4 = ", ".join(f"(CAST(r{k} AS DOUBLE) + 0.5e0) / 2147483647e0 AS u{k}" for k in slots)
    q = f"SELECT m0.*, {step0} FROM ({inner}) m0"
    for i, step in enumerate((step1, step2, step3, step4)):
        q = f"SELECT m{i + 1}.*, {step} FROM ({q}) m{i + 1}"
    return q


def _line_seed(k: int) -> str:
    terms = " + ".join(f"CAST({c} AS BIGINT) * {a + b * k}" for c, a, b in _LINE_KEY)
    return f"({terms} + {k * 1000003}) % {_M}"


def _query_seed(k: int) -> str:
    return f"(qid * {7919 + 2 * k} + {1000003 * k + 17}) % {_M}"


_LINE_IDS = "l_orderkey, l_partkey, l_suppkey, l_linenumber"
_OID = "(((CAST(l_orderkey AS BIGINT) * 1000003 + l_partkey) * 10007 + l_suppkey) % 1000000007) * 8 + l_linenumber"


def _uniform(d: int, dialect: str, point: bool = False, part: int = 8) -> str:
    slots = range(1, 2 * d + 1) if d == 2 else (1, 2, 3, 4, 5, 6)
    low = {0: 1, 1: 2, 2: 5}
    size = {0: 3, 1: 4, 2: 6}
    rows = mixed(f"SELECT {_LINE_IDS} FROM {table('lineitem', dialect)}", _line_seed, (*slots, 7))
    a = ", ".join(f"round(10e0 * u{low[i]}, 6) AS {AXES[i]}0, round(-ln(u{size[i]}) / 3e0, 6) AS w{i}" for i in range(d))
    b = ", ".join(f"{AXES[i]}0, {AXES[i]}0 + {'0e0' if point else f'w{i}'} AS {AXES[i]}1" for i in range(d))
    return f"SELECT {_OID} AS oid, {b} FROM (SELECT {_LINE_IDS}, {a} FROM ({rows}) h WHERE r7 % 8 < {part}) b"


def _micros(c: str, dialect: str) -> str:
    return f"timestampdiff(MICROSECOND, TIMESTAMP_NTZ '1970-01-01 00:00:00', CAST({c} AS TIMESTAMP_NTZ))" if dialect == "spark" else f"epoch_us({c}::TIMESTAMP)"


def _days(c: str, origin: str, dialect: str) -> str:
    return f"datediff(CAST({c} AS DATE), DATE '{origin}')" if dialect == "spark" else f"date_diff('day', DATE '{origin}', CAST({c} AS DATE))"


def _k(dialect: str) -> str:
    return "CAST(get_json_object(props, '$.k') AS DOUBLE)" if dialect == "spark" else "CAST(json_extract_string(props, '$.k') AS DOUBLE)"


def _thin(dialect: str) -> str:
    """An event's time to the day's next event, by a sliver of its value."""
    t = _micros("ts", dialect)
    return f"""SELECT event_id AS oid, CAST(t0 AS DOUBLE) / 1e6 AS x0, CAST(t1 AS DOUBLE) / 1e6 AS x1, value AS y0, value + k * 0.001e0 AS y1 FROM (
      SELECT event_id, value, {_k(dialect)} AS k, {t} - 1704067200000000 AS t0,
             lead({t} - 1704067200000000) OVER (PARTITION BY CAST(ts AS DATE) ORDER BY ts, event_id) AS t1
      FROM {table('events', dialect)}) e WHERE t1 IS NOT NULL"""


def _band(dialect: str) -> str:
    day = _days("l_shipdate", "1995-01-01", dialect)
    return f"""SELECT {_OID} AS oid, l_extendedprice * (1e0 - l_discount) AS x0, l_extendedprice * (1e0 + l_tax) AS x1,
      CAST({day} AS DOUBLE) AS y0, CAST({day} AS DOUBLE) + l_quantity / 50e0 AS y1 FROM {table('lineitem', dialect)}"""


def _lake(dialect: str) -> str:
    return f"""SELECT doc_id AS oid, CAST((doc_id * 7919) % 100000 AS DOUBLE) AS x0, CAST((doc_id * 7919) % 100000 + n_chars AS DOUBLE) AS x1,
      y AS y0, y + CAST(n_chars AS DOUBLE) / 1000e0 AS y1 FROM (
      SELECT doc_id, n_chars, CASE lang WHEN 'de' THEN 0e0 WHEN 'en' THEN 1000e0 WHEN 'es' THEN 2000e0 ELSE 3000e0 END
        + 15e0 * CAST(substring(source, 4) AS BIGINT) AS y FROM {table('documents', dialect)}) d"""


def _trip(dialect: str) -> str:
    t = _micros("ts", dialect)
    w = "OVER (PARTITION BY user_id ORDER BY ts, event_id)"
    return f"""SELECT event_id AS oid, least(v, value) AS x0, greatest(v, value) AS x1, least(j, k) AS y0, greatest(j, k) AS y1,
      CAST(t0 AS DOUBLE) / 1e6 AS z0, CAST(t1 AS DOUBLE) / 1e6 AS z1 FROM (
      SELECT event_id, value, lag(value) {w} AS v, k, lag(k) {w} AS j, t1, lag(t1) {w} AS t0 FROM (
        SELECT event_id, user_id, ts, value, {_k(dialect)} AS k, {t} - 1704067200000000 AS t1 FROM {table('events', dialect)}) e) p WHERE t0 IS NOT NULL"""


def _envelope(dialect: str) -> str:
    day = _days("l_shipdate", "1995-01-01", dialect)
    return f"""SELECT l_orderkey AS oid, min(l_extendedprice) AS x0, max(l_extendedprice) AS x1, CAST(min({day}) AS DOUBLE) AS y0,
      CAST(max({day}) AS DOUBLE) AS y1, min(l_quantity) AS z0, max(l_quantity) AS z1 FROM {table('lineitem', dialect)} GROUP BY l_orderkey"""


def _vectors(d: int, dialect: str) -> str:
    first = 0 if dialect == "spark" else 1
    pair = "vec_id div 2" if dialect == "spark" else "vec_id // 2"
    sides = ", ".join(
        f"min(CAST(embedding[{i + first}] AS DOUBLE)) AS {AXES[i]}0, max(CAST(embedding[{i + first}] AS DOUBLE)) AS {AXES[i]}1" for i in range(d)
    )
    return f"SELECT {pair} AS oid, {sides} FROM {table('embeddings', dialect)} GROUP BY {pair}"


def _repeated(dialect: str) -> str:
    return f"""SELECT {_OID} AS oid, l_quantity AS x0, l_quantity AS x1, CAST(l_linenumber AS DOUBLE) AS y0, CAST(l_linenumber AS DOUBLE) AS y1
      FROM {table('lineitem', dialect)}"""


@dataclass(frozen=True)
class DataSet:
    """d axes; sql(dialect) gives oid and the two bounds of each axis."""

    d: int
    sql: Callable[[str], str]


DATASETS: dict[str, DataSet] = {
    "u2": DataSet(2, lambda x: _uniform(2, x)),
    "u3": DataSet(3, lambda x: _uniform(3, x)),
    "p2": DataSet(2, lambda x: _uniform(2, x, point=True)),
    "thin2": DataSet(2, _thin),
    "band2": DataSet(2, _band),
    "lake2": DataSet(2, _lake),
    "trip3": DataSet(3, _trip),
    "env3": DataSet(3, _envelope),
    "emb3": DataSet(3, lambda x: _vectors(3, x)),
    "emb4": DataSet(4, lambda x: _vectors(4, x)),
    "emb8": DataSet(8, lambda x: _vectors(8, x)),
    "dup2": DataSet(2, _repeated),
    **{f"u2_{k}of8": DataSet(2, lambda x, k=k: _uniform(2, x, part=k)) for k in (1, 2, 4)},
}


# -- workloads: (qid, x_lo, x_hi, ...); a null bound is an open side


def _qids(n: int, dialect: str) -> str:
    return f"SELECT id AS qid FROM range({n})" if dialect == "spark" else f"SELECT range AS qid FROM range({n})"


_NORMAL = "(" + " + ".join(f"u{k}" for k in range(11, 23)) + " - 6e0)"
_SIDE = {1: 1e-4, 2: 1e-2, 3: 10 ** (-4 / 3), 4: 1e-1, 8: 10 ** (-0.5)}


def _axes(d: int, low: Callable[[int], str], side: Callable[[int], str]) -> str:
    return ", ".join(f"{low(i)} AS {AXES[i]}_lo, {low(i)} + {side(i)} AS {AXES[i]}_hi" for i in range(d))


def _span(name: str, dialect: str) -> tuple[str, Callable[[int], str], Callable[[int], str]]:
    """A one-row aggregate of a data set's ranges, and its columns' names for low and width of an axis."""
    d = DATASETS[name].d
    agg = ", ".join(f"min({AXES[i]}0) AS a{i}, max({AXES[i]}1) - min({AXES[i]}0) AS e{i}" for i in range(d))
    return f"(SELECT {agg} FROM ({DATASETS[name].sql(dialect)}) b)", lambda i: f"a{i}", lambda i: f"e{i}"


def uniform(data: str, n: int, dialect: str) -> str:
    """Corners uniform over the domain; sides near normal around the length that covers 0.01 % of it."""
    d = DATASETS[data].d
    h = mixed(_qids(n, dialect), _query_seed, (*range(1, d + 1), *range(11, 23)))
    if data[0] in "up":
        side = f"10e0 * ({_SIDE[d]!r}e0 + 1e-5 * {_NORMAL})"
        return f"SELECT qid, {_axes(d, lambda i: f'10e0 * u{i + 1}', lambda i: side)} FROM ({h}) h"
    span, low, width = _span(data, dialect)
    share = {"trip3": (0.02, 0.05, 0.001), "env3": (0.05,) * 3}.get(data, (_SIDE[d],) * d)
    return (f"SELECT qid, {_axes(d, lambda i: f'{low(i)} + {width(i)} * u{i + 1}', lambda i: f'{width(i)} * ({share[i]!r}e0 + 1e-5 * {_NORMAL})')} "
            f"FROM ({h}) h, {span} s")


def clustered(data: str, n: int, dialect: str) -> str:
    """Three Gaussian blobs: hashed centres, deviation a twentieth of the domain."""
    d = DATASETS[data].d
    h = mixed(_qids(n, dialect), _query_seed, (*range(11, 23), *range(31, 31 + 12 * d)))
    centres = [[(3 * c + 2 * i + 2) % 10 / 10 + 0.05 for i in range(d)] for c in range(3)]
    noise = lambda i: "(" + " + ".join(f"u{k}" for k in range(31 + 12 * i, 43 + 12 * i)) + " - 6e0)"
    at = lambda i: f"(CASE qid % 3 WHEN 0 THEN {centres[0][i]!r}e0 WHEN 1 THEN {centres[1][i]!r}e0 ELSE {centres[2][i]!r}e0 END + {noise(i)} / 20e0)"
    if data[0] in "up":
        side = f"10e0 * ({_SIDE[d]!r}e0 + 1e-5 * {_NORMAL})"
        return f"SELECT qid, {_axes(d, lambda i: f'10e0 * {at(i)}', lambda i: side)} FROM ({h}) h"
    span, low, width = _span(data, dialect)
    return f"SELECT qid, {_axes(d, lambda i: f'{low(i)} + {width(i)} * {at(i)}', lambda i: f'{width(i)} * {_SIDE[d]!r}e0')} FROM ({h}) h, {span} s"


def from_data(data: str, n: int, dialect: str) -> str:
    """Sampled objects (in the order of a hash of their ids), grown by 1.5 extents on each side."""
    d = DATASETS[data].d
    grown = ", ".join(f"{a}0 - 1.5e0 * ({a}1 - {a}0) AS {a}_lo, {a}1 + 1.5e0 * ({a}1 - {a}0) AS {a}_hi" for a in AXES[:d])
    order = f"((oid % {_M}) * 48271 + 11) % {_M}"
    return f"""SELECT CAST(row_number() OVER (ORDER BY h, oid) - 1 AS BIGINT) AS qid, {", ".join(f"{a}_lo, {a}_hi" for a in AXES[:d])} FROM (
      SELECT oid, {order} AS h, {grown} FROM ({DATASETS[data].sql(dialect)}) b ORDER BY h, oid LIMIT {n}) s"""


def sequential(data: str, n: int, dialect: str, of: int = 1000) -> str:
    """Equal boxes whose corners walk the identity line."""
    d = DATASETS[data].d
    return f"SELECT qid, {_axes(d, lambda i: f'10e0 * qid / {of}e0', lambda i: '0.1e0')} FROM ({_qids(n, dialect)}) q"


def partial(data: str, n: int, dialect: str) -> str:
    """The uniform workload with one axis left open, drawn by a hash of the query's number."""
    d = DATASETS[data].d
    axis = f"SELECT qid AS k, CAST(floor(u90 * {d}) AS INT) AS axis FROM ({mixed(_qids(n, dialect), _query_seed, (90,))}) h"
    cols = ", ".join(
        f"CASE WHEN axis = {i} THEN NULL ELSE {AXES[i]}_{s} END AS {AXES[i]}_{s}" for i in range(d) for s in ("lo", "hi")
    )
    return f"SELECT qid, {cols} FROM ({uniform(data, n, dialect)}) w JOIN ({axis}) a ON w.qid = a.k"


WORKLOADS = {"uniform": uniform, "clustered": clustered, "datadist": from_data, "sequential": sequential, "partial": partial}


# -- workloads that a given table poses: a query for each order, its key in place of the query's number


def _keys(dialect: str) -> str:
    """Keys of orders, which pose the queries, as the generators' numbers."""
    return f"SELECT CAST(o_orderkey AS BIGINT) AS qid FROM {table('orders', dialect)}"


def posed(workload: str, data: str, dialect: str, share: float = 1.0) -> str:
    """A workload over the uniform data sets with a query for each order.

    Sequential queries walk the diagonal in the order of keys; share: how far, and so which part of the orders.
    """
    d = DATASETS[data].d
    if workload == "sequential":
        ends = f"SELECT min(qid) AS a, max(qid) + 1 - min(qid) AS e FROM ({_keys(dialect)}) k"
        walk = f"SELECT qid, 10e0 * (qid - a) / CAST(e AS DOUBLE) AS place FROM ({_keys(dialect)}) q, ({ends}) s"
        return f"SELECT qid, {_axes(d, lambda i: 'place', lambda i: '0.1e0')} FROM ({walk}) w WHERE place < 10e0 * {share!r}e0"
    return WORKLOADS[workload](data, 0, dialect).replace(f"({_qids(0, dialect)})", f"({_keys(dialect)})")


# -- frames


def _run(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    frames = {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if "{" + t + "}" in sql}
    return spark.sql(sql, **frames)


def boxes(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(oid, x0, x1, y0, y1, ...) of a data set."""
    return _run(spark, sf_dir, DATASETS[name].sql("spark"))


def posed_queries(spark: SparkSession, sf_dir: str, workload: str, data: str, share: float = 1.0) -> DataFrame:
    """(qid, x_lo, x_hi, ...) of the workload that the orders pose."""
    return _run(spark, sf_dir, posed(workload, data, "spark", share))


def queries(spark: SparkSession, sf_dir: str, workload: str, data: str, n: int) -> DataFrame:
    """(qid, x_lo, x_hi, ...) of a workload over a data set."""
    return _run(spark, sf_dir, WORKLOADS[workload](data, n, "spark"))


def hits_sql(data: str, workload: str, n: int, keep: str = "") -> str:
    """FROM clause for DuckDB: all pairs of a query q and a box b that it meets."""
    d = DATASETS[data].d
    on = " AND ".join(
        f"b.{a}0 <= coalesce(q.{a}_hi, CAST('Infinity' AS DOUBLE)) AND b.{a}1 >= coalesce(q.{a}_lo, CAST('-Infinity' AS DOUBLE))" for a in AXES[:d]
    )
    return f"({WORKLOADS[workload](data, n, 'duckdb')}) q LEFT JOIN ({DATASETS[data].sql('duckdb')}) b ON {on}{keep}"


def counts_sql(data: str, workload: str, n: int) -> str:
    return f"SELECT q.qid, CAST(count(b.oid) AS BIGINT) AS n_hits FROM {hits_sql(data, workload, n)} GROUP BY q.qid"
