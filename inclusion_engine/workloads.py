"""The experiment workloads on the given tables: pairs of frames, with their unary inclusions where these are fixed."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .functions.masks import UnaryInclusion, unary
from .sources.tables import load_table, written

LEFT_ROWS = [(1, "a", "b", "c", "d", "e"), (2, "f", "g", "i", "j", "k")]
RIGHT_ROWS = [(1, "a", "b", "c", "d", None), (2, None, None, "c", "d", None), (3, None, None, "c", "d", "e"), (4, "f", "g", "i", None, None), (5, "f", "g", None, "j", "k")]
TEN = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_shipdate", "o_totalprice"]


@dataclass
class Workload:
    left: DataFrame
    right: DataFrame
    unary: list[UnaryInclusion] | None = None
    same: bool = False


def reduced(x: Workload, u: list[UnaryInclusion]) -> Workload:
    """The distinct vectors of the columns that take part, written once for methods that are held against each other."""
    sides = [written(df.select(*dict.fromkeys(names)).distinct(), "reduced") for df, names in ((x.left, [v.lhs for v in u]), (x.right, [v.rhs for v in u]))]
    return Workload(*sides, u, x.same)


def running_example(spark: SparkSession, sf_dir: str = "") -> Workload:
    left = spark.createDataFrame(LEFT_ROWS, "id long, " + ", ".join(f"a{k} string" for k in range(1, 6)))
    right = spark.createDataFrame(RIGHT_ROWS, "id long, " + ", ".join(f"b{k} string" for k in range(1, 6)))
    return Workload(left, right, unary((f"a{k}", f"b{k}") for k in range(1, 6)))


#: Which of five columns the sightings of a row show, for rows of an odd and of an even key: those of the running example.
SIGHTINGS = {1: [(1, 2, 3, 4), (3, 4), (3, 4, 5)], 0: [(1, 2, 3), (1, 2, 4, 5)]}
#: Five attributes of a supplier, each with its key, so that suppliers with like attributes stay apart.
SUPPLIER_FIVE = ["s_suppkey", "s_name", "s_nationkey", "s_acctbal * 100", "s_acctbal < 0"]


def sighted_suppliers(spark: SparkSession, sf_dir: str) -> Workload:
    """The running example on a whole table: every supplier on the left, and on the right two or three partial sightings of each."""
    rows = load_table(spark, sf_dir, "supplier")
    texts = [F.concat_ws(":", F.col("s_suppkey").cast("string"), F.expr(c).cast("string") if "*" not in c else F.round(F.expr(c)).cast("long").cast("string")) for c in SUPPLIER_FIVE]
    left = rows.select(F.col("s_suppkey").cast("long").alias("id"), *[t.alias(f"a{k}") for k, t in enumerate(texts, 1)])
    right = None
    for rest, shown in SIGHTINGS.items():
        for at, some in enumerate(shown):
            part = left.where(F.pmod("id", F.lit(2)) == rest).select((F.col("id") * 3 + at).alias("id"), *[(F.col(f"a{k}") if k in some else F.lit(None).cast("string")).alias(f"b{k}") for k in range(1, 6)])
            right = part if right is None else right.union(part)
    return Workload(left, right, unary((f"a{k}", f"b{k}") for k in range(1, 6)))


def _wide(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines, orders = load_table(spark, sf_dir, "lineitem"), load_table(spark, sf_dir, "orders")
    return lines.join(orders, lines.l_orderkey == orders.o_orderkey)


def lineitem_orders(spark: SparkSession, sf_dir: str) -> Workload:
    return Workload(load_table(spark, sf_dir, "lineitem"), load_table(spark, sf_dir, "orders"))


def denorm_orders(spark: SparkSession, sf_dir: str) -> Workload:
    wide = _wide(spark, sf_dir).select("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "o_custkey", "o_orderstatus", "o_orderdate", "o_orderpriority", "o_totalprice")
    return Workload(wide, load_table(spark, sf_dir, "orders"))


def _placed(spark: SparkSession, sf_dir: str, name: str, key: str) -> DataFrame:
    nation, region = load_table(spark, sf_dir, "nation"), load_table(spark, sf_dir, "region")
    rows = load_table(spark, sf_dir, name)
    return rows.join(nation, rows[key] == nation.n_nationkey).join(region, nation.n_regionkey == region.r_regionkey)


def supplier_customer(spark: SparkSession, sf_dir: str) -> Workload:
    left = _placed(spark, sf_dir, "supplier", "s_nationkey").select("s_suppkey", "s_nationkey", "n_name", "n_regionkey", "r_name")
    right = _placed(spark, sf_dir, "customer", "c_nationkey").select("c_custkey", "c_nationkey", "n_name", "n_regionkey", "r_name", "c_mktsegment")
    return Workload(left, right)


def customer_supplier(spark: SparkSession, sf_dir: str) -> Workload:
    w = supplier_customer(spark, sf_dir)
    return Workload(w.right, w.left)


def labels_documents(spark: SparkSession, sf_dir: str) -> Workload:
    labels, docs = load_table(spark, sf_dir, "labels"), load_table(spark, sf_dir, "documents")
    return Workload(labels.join(docs, "doc_id").select("doc_id", "lang", "source", "n_chars", "quality", "toxic"), docs)


def lineitem_self(spark: SparkSession, sf_dir: str) -> Workload:
    lines = load_table(spark, sf_dir, "lineitem")
    return Workload(lines, lines, same=True)


def labels_self(spark: SparkSession, sf_dir: str) -> Workload:
    labels = load_table(spark, sf_dir, "labels")
    return Workload(labels, labels, same=True)


def dense_view(spark: SparkSession, sf_dir: str) -> DataFrame:
    cents = lambda c: F.round(F.col(c) * 100).cast("long")
    return _wide(spark, sf_dir).select(
        "l_shipdate", (F.col("l_quantity").cast("long") % 4).alias("a1"), (F.col("l_linenumber").cast("long") % 4).alias("a2"), (F.col("l_partkey") % 4).alias("a3"),
        (F.col("l_suppkey") % 5).alias("a4"), (cents("l_discount") % 3).alias("a5"), (cents("l_tax") % 3).alias("a6"), F.col("l_returnflag").alias("a7"), F.col("l_linestatus").alias("a8"),
        (F.month("l_shipdate").cast("long") % 4).alias("a9"), (F.dayofmonth("l_shipdate").cast("long") % 5).alias("a10"), (cents("l_extendedprice") % 5).alias("a11"), F.col("o_orderstatus").alias("a12"),
        F.col("o_orderpriority").alias("a13"), (F.col("o_custkey") % 4).alias("a14"), F.year("o_orderdate").cast("long").alias("a15"),
    )


#: What is shipped in some weeks of a year, held against some of the next one.
LEFT_WEEKS, RIGHT_WEEKS = "date '1996-01-01'", "date '1997-01-01'"
LEFT_DAYS, FEW_DAYS, MORE_DAYS = 26, 12, 26


def dense(spark: SparkSession, sf_dir: str, days: int = FEW_DAYS, columns: int = 10) -> Workload:
    """Many small maximal inclusions: columns of few values each, of the lines shipped in one period and in another."""
    names = [f"a{k}" for k in range(1, columns + 1)]
    rows = dense_view(spark, sf_dir)
    left, right = (rows.where(f"l_shipdate >= {begin} and l_shipdate < {begin} + interval {n} day").select(*names).distinct() for begin, n in ((LEFT_WEEKS, LEFT_DAYS), (RIGHT_WEEKS, days)))
    return Workload(left, right, unary((c, c) for c in names))


SINGLE_BEFORE = "date '1998-06-01'"


def single(spark: SparkSession, sf_dir: str, n: int = 9) -> Workload:
    """One maximal inclusion of n columns: the lines shipped up to some day in all lines."""
    names = TEN[:n]
    rows = _wide(spark, sf_dir)
    return Workload(rows.where(f"l_shipdate < {SINGLE_BEFORE}").select(*names), rows.select(*names), unary((c, c) for c in names))


def near_miss(spark: SparkSession, sf_dir: str, n: int = 9) -> Workload:
    """All inclusions of n - 1 columns hold, that of all n does not: each column is missing from one copy of the rows."""
    names = TEN[:n]
    # the rows are written once; each copy is a scan of them that a test on its missing column leaves out
    left = written(_wide(spark, sf_dir).select(*names).distinct(), "lines")
    right = None
    for j in range(n):
        copy = left.select(*[F.lit(None).cast(left.schema[c].dataType).alias(c) if j == k else F.col(c) for k, c in enumerate(names)])
        right = copy if right is None else right.union(copy)
    return Workload(left, right, unary((c, c) for c in names))


def minimal_single(spark: SparkSession, n: int) -> Workload:
    """One maximal inclusion of n columns on one row: enough to count accesses, which do not depend on rows."""
    names = [f"a{k}" for k in range(n)]
    row = spark.createDataFrame([("v",) * n], ", ".join(f"{c} string" for c in names))
    return Workload(row, row, unary((c, c) for c in names))


def minimal_near_miss(spark: SparkSession, n: int) -> Workload:
    """A near miss of n columns on one left row and n right rows."""
    w = minimal_single(spark, n)
    return Workload(w.left, spark.createDataFrame([tuple(None if k == j else "v" for k in range(n)) for j in range(n)], w.left.schema), w.unary)


def nested_embeddings(spark: SparkSession, sf_dir: str) -> Workload:
    rows = load_table(spark, sf_dir, "embeddings")
    names = ["vec_id", "embedding", "label"]
    return Workload(rows.where("label < 5").select(*names), rows.select(*names), unary((c, c) for c in names))


EVENTS = ["user_id", "event_type", "props"]


def events_halves(spark: SparkSession, sf_dir: str) -> Workload:
    rows = load_table(spark, sf_dir, "events")
    return Workload(rows.where(F.dayofmonth("ts") > 15), rows.where(F.dayofmonth("ts") <= 15).select(*EVENTS), unary((c, c) for c in EVENTS))


def with_nulls(spark: SparkSession, sf_dir: str, left: bool, right: bool) -> Workload:
    """supplier_customer with one nation's name missing on one side or both."""
    w = supplier_customer(spark, sf_dir)
    blank = lambda df: df.withColumn("n_name", F.expr("nullif(n_name, 'NATION_3')"))
    return Workload(blank(w.left) if left else w.left, blank(w.right) if right else w.right)


def document_lines(spark: SparkSession, sf_dir: str) -> Workload:
    """Lines of each document in the distinct lines of all."""
    docs = load_table(spark, sf_dir, "documents")
    lines = docs.select("doc_id", "lang", F.explode(F.split("text", "\n")).alias("line"))
    return Workload(lines, lines.select(F.col("lang").alias("lang2"), F.col("line").alias("line2")).distinct(), unary([("lang", "lang2"), ("line", "line2")]))
