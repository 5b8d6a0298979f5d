"""SQL functions, the data source, streaming windows and the dealt-with inputs of streams."""

import pytest
from conftest import SF
from pyspark.sql import functions as F

from boxcrack.functions import predicates, sqlfuncs
from boxcrack.operators import joins, packed
from boxcrack.operators.engine import CrackedBoxIndex
from boxcrack.sources import datasets as D
from boxcrack.sources.datasource import BoxSource, LeafReader
from boxcrack.streaming import replay as streaming


def cracked(spark, path):
    index = CrackedBoxIndex.create(D.boxes(spark, SF, "u2"), str(path), 2, leaf_cap=256)
    index.replay(D.queries(spark, SF, "uniform", "u2", 3))
    return index


def test_sql_surface(spark, tmp_path):
    sqlfuncs.register(spark)
    row = spark.sql("SELECT box_intersects(0D, 1D, 0D, 1D, 1D, 2D, 1D, 2D) a, box_side_code(0D, 1D, 0D, 1D, 2D, 3D, 0D, 1D) b, box_area(0D, 2D, 0D, 3D) c, box_intersects(0D, 1D, 0D, 1D, NULL, NULL, 5D, 6D) d").first()
    assert (row["a"], row["b"], row["c"], row["d"]) == (True, 1, 6.0, False)
    faces = spark.sql("SELECT axis, face FROM crack_faces(array(0D, 0D, 0D), array(10D, 10D, 20D), array(3D, 5D, 8D), array(6D, 7D, 15D)) ORDER BY step").collect()
    assert [tuple(r) for r in faces][:2] == [(2, "lo"), (2, "hi")]
    summary = "array(struct(0, 5L, array(1D, 1D), array(2D, 2D)), struct(2, 70L, array(3D, 0D), array(9D, 9D)), struct(1, 80L, array(0D, 0D), array(0.5D, 9D)))"
    pieces = spark.sql(f"SELECT piece, n, is_query FROM crack_pieces({summary}, array(0D, 0D), array(9D, 9D), array(1D, 0D), array(2D, 9D), 4) ORDER BY piece").collect()
    assert [tuple(r) for r in pieces] == [(0, 70, False), (1, 80, False), (2, 5, True)]
    index = cracked(spark, tmp_path / "s")
    sqlfuncs.register_index(spark, index)
    assert spark.sql("SELECT count(*) FROM box_nodes WHERE leaf").first()[0] == index.n_leaves
    assert spark.sql("SELECT sum(n) FROM box_leaf_counts").first()[0] == D.boxes(spark, SF, "u2").count()
    want = D.boxes(spark, SF, "u2").where(predicates.meets([2.0, 2.0], [3.0, 3.0], 2)).count()
    assert spark.sql("SELECT count(*) FROM box_query(2D, 3D, 2D, 3D)").first()[0] == want


def test_data_source_prunes_leaves(spark, tmp_path):
    index = cracked(spark, tmp_path / "s")
    spark.conf.set("spark.sql.python.filterPushdown.enabled", "true")
    spark.dataSource.register(BoxSource)
    df = spark.read.format("boxcrack").option("path", index.store.path).load()
    assert df.count() == D.boxes(spark, SF, "u2").count()
    near = predicates.meets([2.0, 2.0], [3.0, 3.0], 2)
    assert df.where(near).count() == D.boxes(spark, SF, "u2").where(near).count()
    r = LeafReader(df.schema, {"path": index.store.path})
    everything = len(r.partitions())
    r = LeafReader(df.schema, {"path": index.store.path})
    r.high, r.low = {"x0": 0.5, "y0": 0.5}, {"x1": 0.0, "y1": 0.0}
    assert 0 < len(r.partitions()) < everything


def test_late_queries_and_streamed_objects(spark, tmp_path):
    """Objects that arrive as a stream join the forest; a query behind the latest time is answered and set aside."""
    b = D.boxes(spark, SF, "u2")
    index = CrackedBoxIndex.create(b.where("oid % 2 = 0"), str(tmp_path / "s"), 2, leaf_cap=256)
    b.where("oid % 2 = 1").write.parquet(str(tmp_path / "more"))
    streaming.start_inserts(index, spark.readStream.schema(b.schema).parquet(str(tmp_path / "more")), str(tmp_path / "c1")).awaitTermination()
    q = D.queries(spark, SF, "uniform", "u2", 4).withColumn("ts", F.timestamp_seconds(1_700_000_000 + 1000 * (F.col("qid") % 3)))
    for k in range(4):
        q.where(f"qid = {k}").coalesce(1).write.mode("append").parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(q.schema).option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "in"))
    streaming.start(index, stream, str(tmp_path / "out"), str(tmp_path / "c2"), lateness=500.0).awaitTermination()
    out = spark.read.parquet(str(tmp_path / "out"))
    want = {r["qid"]: r["n_hits"] for r in joins.scan_counts(b, q, 2).collect()}
    assert {r["qid"]: r["n_hits"] for r in out.collect()} == want
    assert [r["qid"] for r in streaming.late_answers(out).collect()] == [3]


def test_stream_windows_and_dedup(spark, tmp_path):
    rows = spark.range(20).select((F.col("id") % 15).alias("qid"), F.timestamp_seconds(1_700_000_000 + F.col("id") * 60).alias("ts"), (F.col("id") % 2).alias("user"))
    rows.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    q = streaming.distinct_queries(stream).writeStream.format("memory").queryName("distinct_q").trigger(availableNow=True).start()
    q.awaitTermination()
    assert spark.table("distinct_q").count() == 15
    answers = rows.withColumn("n_hits", F.lit(2))
    w = streaming.hits_per_window(answers, "10 minutes").agg(F.sum("queries"), F.sum("hits")).first()
    assert tuple(w) == (20, 40)
    assert streaming.hits_per_window(answers, "10 minutes", "5 minutes").agg(F.sum("queries")).first()[0] == 40
    assert streaming.sessions(rows, "5 minutes", "user").count() == 2
    assert streaming.late(stream).isStreaming


def test_packed_search_goes_down_the_levels(spark):
    b, q = D.boxes(spark, SF, "u2"), D.queries(spark, SF, "uniform", "u2", 10)
    leaves = packed.directory(packed.leaves_of(b, 2), 2).cache()
    met = packed.search(q, packed.levels(leaves, 2), leaves, 2)
    want = leaves.join(F.broadcast(q), predicates.intersects(2)).select("qid", "leaf")
    assert joins.same_answers(met, want).count() == 0


def test_packing_deals_boxes_once(spark):
    plan = packed.leaves_of(D.boxes(spark, SF, "u2"), 2, partitions=5)._jdf.queryExecution().executedPlan().toString()
    assert plan.count("Exchange") == 1


@pytest.mark.parametrize("times", [1, 3])
def test_packing_of_boxes_that_repeat(spark, times):
    """Repeats may stand on both sides of where a range begins; places among them are free, what leaves hold is not."""
    rows = [(i // times, float(i // times % 37 // 2), float(i // times % 37 // 2), float(i // times * 7 % 31), float(i // times * 7 % 31)) for i in range(400)]
    got = packed.leaves_of(spark.createDataFrame(rows, "oid long, x0 double, x1 double, y0 double, y1 double"), 2, partitions=5).collect()
    want = []
    by_x = sorted(rows, key=lambda r: (r[1], r[0]))
    for slab in range(5):
        by_y = sorted(by_x[80 * slab : 80 * slab + 80], key=lambda r: (r[3], r[0]))
        want += [(*r, 5 * slab + i // 16) for i, r in enumerate(by_y)]
    assert sorted(tuple(r) for r in got) == sorted(want)


def test_leaf_overlaps(spark):
    leaves = spark.createDataFrame([(0, 0.0, 2.0, 0.0, 2.0), (1, 1.0, 3.0, 1.0, 3.0), (2, 5.0, 6.0, 5.0, 6.0)], "leaf long, x0 double, x1 double, y0 double, y1 double")
    assert [tuple(r) for r in joins.leaf_overlaps(leaves, 2).collect()] == [(0, 1, 1.0)]


def test_leaf_overlaps_computes_leaves_once(spark):
    seen = spark.sparkContext.accumulator(0)

    def counted(batches):
        for b in batches:
            seen.add(len(b))
            yield b

    schema = "leaf long, x0 double, x1 double, y0 double, y1 double"
    leaves = spark.createDataFrame([(0, 0.0, 2.0, 0.0, 2.0), (1, 1.0, 3.0, 1.0, 3.0), (2, 5.0, 6.0, 5.0, 6.0)], schema).mapInPandas(counted, schema)
    assert [tuple(r) for r in joins.leaf_overlaps(leaves, 2).collect()] == [(0, 1, 1.0)]
    assert seen.value == 3


def test_stateful_totals_and_routing(spark, tmp_path):
    rows = spark.range(20).select("id", (F.col("id") % 2).alias("user"), F.lit(3).cast("long").alias("n_hits"))
    rows.write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(rows.schema).parquet(str(tmp_path / "in"))
    q = streaming.running_totals(stream, "user").writeStream.format("memory").queryName("totals_q").outputMode("update").trigger(availableNow=True).start()
    q.awaitTermination()
    assert {(r["user"], r["queries"], r["hits"]) for r in spark.table("totals_q").collect()} == {(0, 10, 30), (1, 10, 30)}
    index = cracked(spark, tmp_path / "s")
    asked = D.queries(spark, SF, "uniform", "u2", 4).withColumn("ts", F.timestamp_seconds(F.col("qid")))
    got = {(r["qid"], r["leaf"]) for r in streaming.route(asked, index.directory(), 2).collect()}
    want = set()
    for r in asked.collect():
        a, b = index.route([r["x_lo"], r["y_lo"]], [r["x_hi"], r["y_hi"]])
        want |= {(r["qid"], x["leaf"]) for x in a + b}
    assert got == want


def test_array_boxes_and_sampled_medians(spark):
    from boxcrack.functions import udfs

    df = spark.createDataFrame([([0.0] * 9, [1.0] * 9, [2.0] + [0.0] * 8, [3.0] * 9), ([0.0] * 9, [1.0] * 9, [0.5] * 9, [3.0] * 9)], "lo array<double>, hi array<double>, qlo array<double>, qhi array<double>")
    got = df.select(udfs.side_string("lo", "hi", "qlo", "qhi").alias("s"), udfs.intersects_arrays("lo", "hi", "qlo", "qhi").alias("m"), udfs.volume_arrays("lo", "hi").alias("v")).collect()
    assert [tuple(r) for r in got] == [("1" + "0" * 8, False, 1.0), ("0" * 9, True, 1.0)]
    m = D.boxes(spark, SF, "u2").groupBy().agg(udfs.sampled_median("x0").alias("m")).first()["m"]
    assert 0 < m < 10


def test_metrics_sink(spark, tmp_path):
    from boxcrack.operators import replay

    b, q = D.boxes(spark, SF, "u2"), D.queries(spark, SF, "uniform", "u2", 5)
    for m in ("cbt", "packed"):
        replay.write_metrics(replay.replay(b, q, 2, method=m), str(tmp_path / "m"), m, "uniform")
    t = spark.read.parquet(str(tmp_path / "m"))
    assert t.groupBy("method").count().count() == 2
    assert replay.node_counts(replay.totals(q, t.where("method = 'cbt'"))).count() == 15
