"""Every method runs on every workload of the table of methods."""

from inclusion_engine import queries as q
from inclusion_engine.functions.masks import unary
from inclusion_engine.workloads import Workload


def test_all_methods_on_all_workloads(spark, monkeypatch):
    rows = spark.createDataFrame([(k, k % 2, 1 - k % 2) for k in range(20)], "doc_id int, quality int, toxic int")
    pairs = unary([("quality", "toxic"), ("toxic", "quality"), ("quality", "doc_id")])
    monkeypatch.setattr(q, "RESULTS", {"labels_self": (lambda spark, folder: Workload(rows, rows, pairs, True), 3, "")})
    found = {r.method: r for r in q.QUERIES["methods_table"](spark, "").collect()}
    assert set(found) == {"hyperclique", "refine", "repository"}
    assert {(r.n_maximal, r.longest, r.outcome) for r in found.values()} == {(found["refine"].n_maximal, found["refine"].longest, "ok")}
    assert found["repository"].coordinates > 0
