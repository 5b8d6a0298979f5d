"""The named queries against their SQL, the leaf store, streaming, joins and plans."""

import pytest
from conftest import SF, rows_of
from pyspark.sql import functions as F

import __spark_entry__ as entry
from boxcrack import queries as Q
from boxcrack.functions import predicates
from boxcrack.operators import joins, replay
from boxcrack.operators.engine import CrackedBoxIndex
from boxcrack.sources import boxes as shapes
from boxcrack.sources import datasets as D


@pytest.mark.parametrize("name", sorted(Q.ORACLES))
def test_query_equals_sql(spark, duck, name):
    # The SQL of the first cracks fixes the order of cracks that the larger table has
    sf = SF.replace("0.001", "0.01") if name.startswith("first_crack") else SF
    got = Q.QUERIES[name](spark, sf).toPandas()
    want = duck(Q.ORACLES[name], sf)
    assert sorted(got.columns) == sorted(want.columns)
    assert rows_of(got) == rows_of(want)


@pytest.mark.parametrize("name", sorted(set(Q.QUERIES) - set(Q.ORACLES)))
def test_query_without_sql_runs(spark, name):
    got = Q.QUERIES[name](spark, SF).toPandas()
    assert len(got)
    for c in got.columns:  # counters and seconds are never negative; only a point that is never reached may be missing
        if got[c].dtype.kind in "if" and c not in ("qid", "overtakes_at", "last_change", "all_regular", "x0", "x1", "y0", "y1", "z0", "z1"):
            assert (got[c] >= 0).all() and got[c].notna().all()


def test_entry(spark):
    assert entry.entry(spark).count() == 20
    assert set(entry.oracle_sql()) <= set(entry.queries())


def test_leaf_store_epochs_and_bounds(spark, tmp_path):
    b = D.boxes(spark, SF, "u2").cache()
    q = D.queries(spark, SF, "uniform", "u2", 5)
    index = CrackedBoxIndex.create(b, str(tmp_path / "store"), 2, leaf_cap=256)
    want = {r["qid"]: r["n_hits"] for r in joins.scan_counts(b, q, 2).collect()}
    assert {k: a.n_hits for k, a in index.replay(q)} == want
    assert index.bounds_hold() and sum(x["n"] for x in index.leaves.values()) == b.count()
    assert index.store.epochs() == list(range(index.epoch + 1)) and index.epoch > 0
    old = CrackedBoxIndex.open(spark, str(tmp_path / "store"), 2, leaf_cap=256, epoch=0)
    assert len(old.leaves) == 1
    again = CrackedBoxIndex.open(spark, str(tmp_path / "store"), 2, leaf_cap=256)
    assert {k: a.n_hits for k, a in again.replay(q)} == want


@pytest.mark.parametrize("data, workload", [("u2", "sequential"), ("u3", "uniform")])
def test_stochastic_cracks_in_the_leaf_store(spark, tmp_path, data, workload):
    """Answers stay, every leaf's box holds its objects, and a crack leaves a piece more than without the step."""
    b, q, d = Q._inputs(spark, SF, data, workload, 3)
    want = {r["qid"]: r["n_hits"] for r in joins.scan_counts(b, q, d).collect()}
    made = {}
    for st in (False, True):
        index = CrackedBoxIndex.create(b, str(tmp_path / f"s{st}"), d, leaf_cap=128, stochastic=st)
        answers = dict(index.replay(q))
        assert {k: a.n_hits for k, a in answers.items()} == want and index.bounds_hold()
        made[st] = answers[0].pieces
        kinds = index.counts()
        assert kinds["regular"] + kinds["irregular"] == index.n_leaves == index.directory().count()
    assert made[True] == made[False] + 1 or made[False] == 0 < made[True]


def test_objects_that_come_later(spark, tmp_path):
    b, q, d = Q._inputs(spark, SF, "u2", "uniform", 2)
    index = CrackedBoxIndex.create(b.limit(0), str(tmp_path / "s"), d, leaf_cap=128)
    assert index.count([0.0, 0.0], [9.0, 9.0]).n_hits == 0
    for k in range(3):
        index.insert(b.where(f"oid % 3 = {k}"))
        index.build(q)
    want = {r["qid"]: r["n_hits"] for r in joins.scan_counts(b, q, d).collect()}
    assert {k: a.n_hits for k, a in index.replay(q)} == want and index.bounds_hold()
    again = CrackedBoxIndex.open(spark, str(tmp_path / "s"), d, leaf_cap=128)
    assert {k: a.n_hits for k, a in again.replay(q)} == want and again.n_leaves == index.n_leaves


def test_large_leaves_get_several_files(spark, tmp_path, monkeypatch):
    from boxcrack.sources import leafstore

    monkeypatch.setattr(leafstore, "FILE_ROWS", 500)
    b = D.boxes(spark, SF, "u2")
    CrackedBoxIndex.create(b, str(tmp_path / "s"), 2)
    assert len(list((tmp_path / "s" / "data" / "epoch=0" / "leaf=0").glob("*.parquet"))) > 3  # as many as the hashes of the parts differ


def test_shards_follow_the_number_of_boxes(spark, monkeypatch):
    """By default a replay has more than one task once there are boxes for it."""
    n = D.boxes(spark, SF, "u2").count()
    assert replay.shards_for(spark, 10) == 1 and replay.shards_for(spark, 5 * replay.SHARD_ROWS) >= 5
    monkeypatch.setattr(replay, "LEAST_ROWS", n // 4)
    b, q, d = Q._inputs(spark, SF, "u2", "uniform")
    for method in replay.METHODS:
        if method != "inserted":
            assert replay.replay(b, q, d, method=method).rdd.getNumPartitions() == min(4, spark.sparkContext.defaultParallelism)
    assert joins.same_answers(replay.counts(b, q, d), replay.counts(b, q, d, shards=1)).count() == 0


def test_baselines_time_search_and_bytes_by_themselves(spark):
    b, q, d = Q._inputs(spark, SF, "u2", "uniform")
    for m in replay.POINT_METHODS:
        rows = replay.replay(b, q, d, method=m).toPandas()
        assert (rows.search_s > 0).all() and (rows.adapt_s >= 0).all() and rows.adapt_s.sum() > 0
        assert rows["bytes"].max() > 8 * b.count()


def test_deferred_rewrites_leave_leaves_alone(spark, tmp_path):
    b = D.boxes(spark, SF, "u2")
    q = D.queries(spark, SF, "uniform", "u2", 2)
    index = CrackedBoxIndex.create(b, str(tmp_path / "store"), 2, leaf_cap=256, rewrite_budget=10)
    want = {r["qid"]: r["n_hits"] for r in joins.scan_counts(b, q, 2).collect()}
    assert {k: a.n_hits for k, a in index.replay(q)} == want and index.epoch == 0


def test_shards_do_not_change_answers(spark):
    b, q = D.boxes(spark, SF, "u3").cache(), D.queries(spark, SF, "uniform", "u3", 30)
    one = replay.counts(b, q, 3)
    assert joins.same_answers(one, replay.counts(b, q, 3, shards=5)).count() == 0


def test_shapes_and_quarantine(spark):
    df = spark.createDataFrame([(1, 3.0, 1.0, 2.0, 5.0), (2, None, 1.0, 2.0, 3.0)], "id long, a double, b double, c double, d double")
    made = shapes.from_corners(df, "id", ["a", "c"], ["b", "d"])
    assert made.first()[1:] == (1.0, 3.0, 2.0, 5.0)
    bad = spark.createDataFrame([(1, 0.0, 1.0, 0.0, 1.0), (2, 2.0, 1.0, 0.0, 1.0), (3, float("nan"), 1.0, 0.0, 1.0), (4, None, 1.0, 0.0, 1.0)], "oid long, x0 double, x1 double, y0 double, y1 double")
    good, quarantine = shapes.checked(bad, 2)
    assert (good.count(), quarantine.count()) == (1, 3)
    v = spark.createDataFrame([(1, [[0.0, 5.0], [2.0, 1.0]])], "id long, v array<array<double>>")
    assert shapes.from_vertices(v, "id", "v", 2).first()[1:] == (0.0, 2.0, 1.0, 5.0)
    c = spark.createDataFrame([(1, 5.0, 2.0)], "id long, m double, s double")
    assert shapes.from_center(c, "id", ["m"], ["s"]).first()[1:] == (4.0, 6.0)


def test_boxes_from_files_by_spec(spark, tmp_path):
    spec = shapes.BoxSpec(("k",), ("a", "t0"), ("b", "t1"))
    schema = "k long, a double, b double, t0 timestamp, t1 timestamp"
    (tmp_path / "b.csv").write_text("1,0.5,1.5,2024-01-01T00:00:00Z,2024-01-01T00:00:01Z\n2,oops,1,2024-01-01T00:00:00Z,2024-01-01T00:00:01Z\n3,2,1,2024-01-01T00:00:00Z,2024-01-01T00:00:01Z\n")
    (tmp_path / "b.json").write_text('{"k": 1, "a": 0.5, "b": 1.5, "t0": "2024-01-01T00:00:00Z", "t1": "2024-01-01T00:00:01Z"}\n')
    good, bad = shapes.read(spark, str(tmp_path / "b.csv"), "csv", schema, spec)
    assert [r["oid"] for r in good.collect()] == [1] and {r["oid"] for r in bad.collect()} == {2, 3}
    row = good.first()
    assert (row["x0"], row["x1"], row["y1"] - row["y0"]) == (0.5, 1.5, 1e6)
    assert shapes.read(spark, str(tmp_path / "b.json"), "json", schema, spec)[0].collect() == good.collect()
    two = shapes.boxes(spark.read.parquet(f"{SF}/lineitem.parquet"), shapes.BoxSpec(("l_orderkey", "l_linenumber"), ("l_quantity",), ("l_extendedprice",)))[0]
    assert two.columns == ["oid", "x0", "x1"] and two.count() > 0
    for wrong in (shapes.BoxSpec(("k",), ("a",), ()), shapes.BoxSpec(("nope",), ("a",), ("b",))):
        with pytest.raises(ValueError):
            wrong.columns(spark.createDataFrame([(1, 0.0, 1.0)], "k long, a double, b double"))


def test_range_predicates_reach_the_scan(spark, tmp_path):
    D.boxes(spark, SF, "u2").write.parquet(str(tmp_path / "b"))
    plan = spark.read.parquet(str(tmp_path / "b")).where(predicates.meets([1.0, 1.0], [2.0, 2.0], 2)).select("oid")
    text = plan._jdf.queryExecution().executedPlan().toString()
    assert "LessThanOrEqual(x0,2.0)" in text  # the rest of the list is cut off in the plan's text


def test_point_methods_need_no_extension_on_points(spark):
    b, q = D.boxes(spark, SF, "p2"), D.queries(spark, SF, "uniform", "p2", 20)
    r = replay.totals(q, replay.replay(b, q, 2, method="kd_adaptive", extent="none"))
    assert r.agg(F.sum("false_hits")).first()[0] == 0


def test_ways_beyond_the_broadcast_bound(spark, monkeypatch):
    b, q = D.boxes(spark, SF, "u2").cache(), D.queries(spark, SF, "partial", "u2", 12)
    near = [joins.scan_counts(b, q, 2).toPandas(), joins.touched(b, q, 2).count(), joins.untouched(b, q, 2).count()]
    monkeypatch.setattr(joins, "few", lambda rows, most=0: False)
    far = [joins.scan_counts(b, q, 2).toPandas(), joins.touched(b, q, 2).count(), joins.untouched(b, q, 2).count()]
    assert rows_of(near[0]) == rows_of(far[0]) and near[1:] == far[1:]
    with pytest.raises(ValueError):
        joins.broadcast_checked(q)


def test_without_the_training_data_operators(spark):
    """The entry point and the rest work when the optional subpackage is absent."""
    import subprocess
    import sys

    code = (
        "import sys\n"
        "class Block:\n"
        "    def find_spec(self, name, path=None, target=None):\n"
        "        if name == 'boxcrack.llm' or name == 'corpus_pipeline': raise ModuleNotFoundError(name)\n"
        "sys.meta_path.insert(0, Block())\n"
        "import __spark_entry__ as e\n"
        "assert e.queries() and not any(k.startswith('op1') or k == 'pipeline' for k in e.queries())\n"
        "assert set(e.oracle_sql()) <= set(e.queries())\n"
    )
    subprocess.run([sys.executable, "-c", code], check=True, timeout=120)


def test_tree_forms_search_all_boxes(spark):
    """Every form finds what a scan of the whole data set finds."""
    b, q, d = Q._inputs(spark, SF, "u2", "uniform")
    want = joins.scan_counts(b, q, d).agg({"n_hits": "sum"}).first()[0]
    assert {r["n_hits"] for r in Q.QUERIES["tree_forms_u2"](spark, SF).collect()} == {want}
    bytes_of = {r["method"]: r["bytes"] for r in Q.QUERIES["build_times_u2"](spark, SF).collect()}
    assert min(bytes_of.values()) >= 8 * b.count()


def test_sequential_work_walks_the_whole_diagonal(spark):
    b, q, d = Q._inputs(spark, SF, "u2", "sequential", 1000)
    assert q.agg(F.max("x_lo")).first()[0] > 9.9
    want = joins.scan_counts(b, q, d).agg({"n_hits": "sum"}).first()[0]
    assert {r["n_hits"] for r in Q.QUERIES["sequential_stochastic_u2"](spark, SF).collect()} == {want}
    assert Q.QUERIES["time_per_query_u2"](spark, SF).count() == 1000


def test_as_of_has_every_user(spark):
    users = {r["user_id"] for r in spark.read.parquet(f"{SF}/events.parquet").select("user_id").distinct().collect()}
    assert {r["user_id"] for r in Q.QUERIES["asof_epoch_join_all"](spark, SF).collect()} == users


@pytest.mark.parametrize("name", ["worked_example_3d", "workload_coverage", *[f"workload_{w}_{x}{e}" for w, x, e, _ in Q.POSED]])
def test_workloads_read_a_given_table(spark, name, monkeypatch):
    """Spark's tasks read the table that poses the queries, and every row of it counts."""
    read = []
    run = D._run
    monkeypatch.setattr(D, "_run", lambda s, p, sql: read.append(sql) or run(s, p, sql))
    rows = Q.QUERIES[name](spark, SF).toPandas()
    table = "lineitem" if name.startswith("worked") else "orders"
    assert read and all("{" + table + "}" in x and "range(" not in x for x in read)
    if name.startswith("workload") and name not in ("workload_coverage", "workload_sequential_u2"):
        assert sorted(rows.qid) == sorted(spark.read.parquet(f"{SF}/orders.parquet").toPandas().o_orderkey)


def test_grid_join_plans_only_ways_that_are_taken(spark):
    """Its plan stays small whatever expressions the queries come from."""
    b, q, d = Q._inputs(spark, SF, "u2", "uniform")
    plan = joins.grid_join(b, q, d)._jdf.queryExecution().optimizedPlan().toString()
    assert plan.count("Join Inner") == 1 and "Union" not in plan
