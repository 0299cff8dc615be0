"""The values of a table are never broadcast, for which the driver would hold them, however small Spark takes them to be."""

from inclusion_engine.functions import masks
from inclusion_engine.plans import sides as s


def test_values_are_not_broadcast(spark, monkeypatch):
    plans, written = {}, s.written
    plan_of = lambda df: df._jdf.queryExecution().executedPlan().toString()
    monkeypatch.setattr(s, "written", lambda df, name="table": plans.setdefault(name, []).append(plan_of(df)) or written(df, name))
    rows = spark.createDataFrame([(k % 3, k % 5) for k in range(30)], "a int, b int")
    sides = s.Sides(rows, rows, masks.unary((c, c) for c in "ab")).stored()
    assert int(spark.conf.get("spark.sql.autoBroadcastJoinThreshold").rstrip("b")) >= 1 << 20
    assert sides.invalid([3]) == set()
    assert len(plans["codes"]) == 2 and not any("BroadcastHashJoin" in p for p in plans["codes"])
    assert "BroadcastHashJoin" not in plan_of(sides._lacking([3])) + plan_of(sides._lacking([3], True))
    sides.forget()
