from datetime import datetime

from pyspark.sql import functions as F

from inclusion_engine import workloads as w
from inclusion_engine.functions.masks import unary
from inclusion_engine.operators.joins import asof_join, equal_join, range_join
from inclusion_engine.plans import applications as app
from inclusion_engine.plans import database as db
from inclusion_engine.plans.ledger import Ledger, ledger_frame
from inclusion_engine.plans.miner import max_inclusions
from inclusion_engine.sources.tables import load_table
from inclusion_engine.streaming.miner import StreamingMiner, stateful, windowed

SF = "/root/testdata/sf0.001"


def small(spark):
    return {t: load_table(spark, SF, t) for t in ("region", "nation", "supplier")}


def test_database(spark, tmp_path):
    results = db.discover_database(small(spark), min_unary=1)
    frame = db.inclusions_frame(spark, results)
    stats = {(r.left, r.right): r for r in db.stats_frame(spark, results).collect()}
    assert stats["supplier", "nation"].n_unary >= 1
    for kind in ("cube", "rollup", "grouping_sets"):
        total = db.stats_cube(frame, kind).where("left is null and right is null and arity is null").first().n
        assert total == sum(s.n_maximal for s in stats.values())
    assert db.top_inclusions(frame, 1).count() == len(stats)
    db.to_json(frame, str(tmp_path / "j"))
    assert db.diff_results(frame, db.from_json(spark, str(tmp_path / "j"))).count() == 0
    assert app.join_paths(frame, "supplier", "region", 2).count() >= 1


def test_applications(spark):
    x = w.labels_documents(spark, SF)
    r = max_inclusions(x.left, x.right, None, "refine")
    assert (["doc_id"], ["doc_id"]) in app.foreign_keys(r, x.right, minimal=True)
    assert ["lang", "source", "n_chars"] == sorted(app.redundant_columns(r, x.right)["R[doc_id] ⊆ S[doc_id]"], key=["lang", "source", "n_chars"].index)
    plan = app.drop_redundant_semi_join(x.left, x.right, ["doc_id"], ["doc_id"], r)._jdf.queryExecution().optimizedPlan().toString()
    assert "LeftSemi" not in plan
    assert "LeftSemi" in app.drop_redundant_semi_join(x.left, x.right, ["quality"], ["n_chars"])._jdf.queryExecution().optimizedPlan().toString()
    assert app.drop_redundant_join(x.left, x.right, ["doc_id"], ["doc_id"], r).count() == x.left.count()
    bad = app.check_integrity(x.left, x.right, [(["quality"], ["n_chars"]), (["doc_id"], ["doc_id"])])
    assert {b.declared for b in bad.collect()} <= {"R[quality] ⊆ S[n_chars]"}
    assert ledger_frame(spark, [Ledger(method="x")]).first().method == "x"


def test_joins(spark):
    a = spark.createDataFrame([(1, None), (2, "x")], "i int, k string")
    b = spark.createDataFrame([(None, 5), ("x", 6)], "k2 string, v int")
    assert equal_join(a, b, [("k", "k2")]).count() == 1
    assert equal_join(a, b, [("k", "k2")], nulls="equal", hint="merge").count() == 2
    points = spark.createDataFrame([(float(p),) for p in range(20)], "p double")
    ranges = spark.createDataFrame([(1.0, 4.0, "a"), (3.0, 15.0, "b")], "lo double, hi double, name string")
    assert range_join(points, ranges, "p", "lo", "hi", 5.0).count() == 3 + 12
    left = spark.createDataFrame([("k", 5), ("k", 1), ("q", 9)], "g string, t int")
    right = spark.createDataFrame([("k", 2, "old"), ("k", 5, "new"), ("q", 10, "late")], "g string, t int, v string")
    got = {(r.g, r.t): r.v for r in asof_join(left, right, "t", ["g"], ["v"]).collect()}
    assert got == {("k", 5): "new", ("k", 1): None, ("q", 9): None}


def test_stream_equals_batch_under_replay(spark, tmp_path):
    x = w.events_halves(spark, SF)
    left = x.left.select(*w.EVENTS)
    expected = max_inclusions(left, x.right, x.unary, "refine").masks
    miner = StreamingMiner(x.right, x.unary, str(tmp_path / "state"))
    left.orderBy(F.rand(3)).repartition(5).write.parquet(str(tmp_path / "in"))
    stream = spark.readStream.schema(left.schema).option("maxFilesPerTrigger", 2).parquet(str(tmp_path / "in"))
    miner.start(stream, str(tmp_path / "checkpoint")).awaitTermination()
    assert miner.current(spark) == expected
    miner.process(left.limit(50), 100)
    assert miner.current(spark) == expected


def test_windows_and_state(spark, tmp_path):
    left = spark.createDataFrame([(datetime(2024, 1, 1, 1), "a", "b"), (datetime(2024, 1, 2, 1), "a", "c")], "ts timestamp_ntz, p string, q string")
    right = spark.createDataFrame([("a", "b"), ("a", "x"), ("y", "c")], "p2 string, q2 string")
    u = unary([("p", "p2"), ("q", "q2")])
    got = {r.start.day: r.family for r in windowed(left, right, u, "ts", "1 day").collect()}
    assert got == {1: [3], 2: [1, 2]}
    assert windowed(left, right, u, "ts", "2 days", "1 day").count() >= 2
    assert windowed(left, right, u, "ts", "1 day", gap="2 hours").count() == 2
    spark.createDataFrame([("k", [3]), ("k", [1, 2]), ("q", [3])], "key string, family array<long>").coalesce(1).write.parquet(str(tmp_path / "f"))
    stream = spark.readStream.schema("key string, family array<long>").parquet(str(tmp_path / "f"))
    q = stateful(stream, "key", 2).writeStream.format("memory").queryName("state_out").outputMode("update").trigger(availableNow=True).start()
    assert q.awaitTermination(120)
    last = {r.key: r.family for r in spark.sql("select * from state_out").collect()}
    assert last == {"k": [1, 2], "q": [3]}


def test_entry(spark):
    import __spark_entry__ as e

    got = e.entry(spark)
    assert got.columns == ["arity", "text"] and got.count() == 6
    assert set(e.oracle_sql()) <= set(e.queries())
