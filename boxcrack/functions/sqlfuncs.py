"""The SQL surface: box predicates as SQL functions, leaves as views, and table functions."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import Row, SparkSession
from pyspark.sql.functions import udtf

from boxcrack.plans import cascade

_BOX = "a0 DOUBLE, a1 DOUBLE, b0 DOUBLE, b1 DOUBLE"
_QUERY = "p0 DOUBLE, p1 DOUBLE, q0 DOUBLE, q1 DOUBLE"
#: name -> parameters, type, body; two axes, null faces are open sides
FUNCTIONS = {
    "box_intersects": (f"{_BOX}, {_QUERY}", "BOOLEAN",
                       "a0 <= coalesce(p1, a0) AND a1 >= coalesce(p0, a1) AND b0 <= coalesce(q1, b0) AND b1 >= coalesce(q0, b1)"),
    "box_inside": (f"{_BOX}, {_QUERY}", "BOOLEAN",
                   "a0 >= coalesce(p0, a0) AND a1 <= coalesce(p1, a1) AND b0 >= coalesce(q0, b0) AND b1 <= coalesce(q1, b1)"),
    "box_side_code": (f"{_BOX}, {_QUERY}", "INT",
                      "CASE WHEN a1 < p0 THEN 1 WHEN a0 > p1 THEN 2 ELSE 0 END + 3 * CASE WHEN b1 < q0 THEN 1 WHEN b0 > q1 THEN 2 ELSE 0 END"),
    "box_area": (_BOX, "DOUBLE", "(a1 - a0) * (b1 - b0)"),
    "box_margin": (_BOX, "DOUBLE", "(a1 - a0) + (b1 - b0)"),
    "box_enlargement": (f"{_BOX}, {_QUERY}", "DOUBLE",
                        "(greatest(a1, p1) - least(a0, p0)) * (greatest(b1, q1) - least(b0, q0)) - (a1 - a0) * (b1 - b0)"),
    "box_overlap": (f"{_BOX}, {_QUERY}", "DOUBLE",
                    "greatest(least(a1, p1) - greatest(a0, p0), 0D) * greatest(least(b1, q1) - greatest(b0, q0), 0D)"),
}


class CrackFaces:
    """SELECT * FROM crack_faces(lo, hi, qlo, qhi): the faces of a query that a leaf's box would be cracked on, in the
    order that they take if every piece keeps the leaf's other bounds."""

    def eval(self, lo: Row, hi: Row, qlo: Row, qhi: Row) -> Iterator[tuple]:
        lo, hi, qlo, qhi = ([float(v) for v in x] for x in (lo, hi, qlo, qhi))
        faces = cascade.eligible_faces(lo, hi, qlo, qhi)
        step = 0
        while (axis := cascade.pick_axis(lo, hi, faces)) is not None:
            face = cascade.pick_face(lo[axis], hi[axis], faces[axis], qlo[axis], qhi[axis])
            faces[axis].remove(face)
            at = qlo[axis] if face == "lo" else qhi[axis]
            (lo if face == "lo" else hi)[axis] = at
            yield step, axis, face, at
            step += 1


class CrackPieces:
    """SELECT * FROM crack_pieces(summary, lo, hi, qlo, qhi, leaf_cap): the pieces of a leaf's crack, in order; summary: an
    array of (side_code, n, lo, hi), the counts and bounds of the leaf's objects by side code."""

    def eval(self, summary: list, lo: Row, hi: Row, qlo: Row, qhi: Row, leaf_cap: int) -> Iterator[tuple]:
        lo, hi, qlo, qhi = ([float(v) for v in x] for x in (lo, hi, qlo, qhi))
        d = len(lo)
        groups = [cascade.Group(tuple(g[0] // 3**i % 3 for i in range(d)), g[1], list(g[2]), list(g[3])) for g in summary]
        for k, p in enumerate(cascade.plan(groups, lo, hi, qlo, qhi, leaf_cap).pieces):
            yield k, p.n, p.is_query, p.exact, list(p.lo), list(p.hi)


def register(spark: SparkSession) -> None:
    """Temporary functions box_*, and the table functions box_query, crack_faces and crack_pieces."""
    for name, (args, kind, body) in FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}({args}) RETURNS {kind} RETURN {body}")
    spark.udtf.register("crack_faces", udtf(CrackFaces, returnType="step int, axis int, face string, at double"))
    pieces = "piece int, n bigint, is_query boolean, exact boolean, lo array<double>, hi array<double>"
    spark.udtf.register("crack_pieces", udtf(CrackPieces, returnType=pieces))


def register_index(spark: SparkSession, index) -> None:
    """Views of an index: box_leaves (its directory), box_nodes (the tree over it) and, per leaf kind, box_leaf_counts; and box_query(p0, p1, q0, q1),
    a table function over the objects of a two-axis index that the scan prunes by its comparisons."""
    index.directory().createOrReplaceTempView("box_leaves")
    nodes = [] if index.tree is None else [(k, depth, x.is_leaf, 0 if x.is_leaf else len(x.children), x.lo.tolist(), x.hi.tolist()) for k, (x, depth) in enumerate(index.tree.walk())]
    spark.createDataFrame(nodes, "node bigint, depth int, leaf boolean, children int, lo array<double>, hi array<double>").createOrReplaceTempView("box_nodes")
    spark.sql("CREATE OR REPLACE TEMPORARY VIEW box_leaf_counts AS SELECT regular, count(*) AS leaves, sum(n) AS n FROM box_leaves GROUP BY regular")
    index.store.read(list(index.leaves.values())).createOrReplaceTempView("box_objects")
    spark.sql(
        "CREATE OR REPLACE TEMPORARY FUNCTION box_query(p0 DOUBLE, p1 DOUBLE, q0 DOUBLE, q1 DOUBLE) RETURNS TABLE (oid BIGINT) "
        "RETURN SELECT oid FROM box_objects WHERE x0 <= p1 AND x1 >= p0 AND y0 <= q1 AND y1 >= q0"
    )


def register_metrics(spark: SparkSession, path: str) -> None:
    """The view box_metrics over a metrics table that replay.write_metrics wrote."""
    spark.read.parquet(path).createOrReplaceTempView("box_metrics")
