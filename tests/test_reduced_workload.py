"""What methods are held against each other on: the distinct vectors of the columns that take part, with the same result."""

from inclusion_engine import workloads as w
from inclusion_engine.functions.masks import unary
from inclusion_engine.plans.miner import max_inclusions
from inclusion_engine.sources.tables import is_scan


def test_reduced(spark):
    left = spark.createDataFrame([(k, k % 3, "x") for k in range(30)], "id long, a int, b string")
    right = spark.createDataFrame([(k % 4, "x" if k % 4 else None) for k in range(40)], "c int, d string")
    u = unary([("a", "c"), ("b", "d")])
    x = w.reduced(w.Workload(left, right), u)
    assert is_scan(x.left) and is_scan(x.right)
    assert (x.left.columns, x.left.count(), x.right.columns, x.right.count()) == (["a", "b"], 3, ["c", "d"], 4)
    assert max_inclusions(x.left, x.right, u, "refine").masks == max_inclusions(left, right, u, "refine").masks == [1, 2]
