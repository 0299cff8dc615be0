"""Readers, row ids, projections, and the canonical form in which values are compared."""

from __future__ import annotations

import atexit
import gc
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load_table(spark: SparkSession, folder: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{folder}/{name}.parquet")


def read_csv(spark: SparkSession, path: str, schema: str | T.StructType, **options: str) -> DataFrame:
    return spark.read.schema(schema).options(header="true", **options).csv(path)


def read_json(spark: SparkSession, path: str, schema: str | T.StructType) -> DataFrame:
    return spark.read.schema(schema).json(path)


def read_orc(spark: SparkSession, path: str) -> DataFrame:
    return spark.read.orc(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str | None = None, lower: int = 0, upper: int = 0, parts: int = 1, **options: str) -> DataFrame:
    """A table of a database server; with a numeric column and its bounds, read in parallel ranges."""
    reader = spark.read.format("jdbc").options(url=url, dbtable=table, **options)
    if column:
        reader = reader.options(partitionColumn=column, lowerBound=lower, upperBound=upper, numPartitions=parts)
    return reader.load()


def shared_folder(spark: SparkSession) -> str:
    """The folder of ``spark.checkpoint.dir``.

    Where it is unset, one is set: in the warehouse, or on a single machine (a local
    master, as in tests) a temporary one that goes when Python ends.
    """
    folder = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if not folder:
        if spark.sparkContext.master.startswith("local["):
            folder = tempfile.mkdtemp(prefix="shared-")
            atexit.register(shutil.rmtree, folder, True)
        else:
            folder = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_shared"
        spark.sparkContext.setCheckpointDir(folder)
    return folder.rstrip("/")


def written(df: DataFrame, name: str = "table") -> DataFrame:
    """Write a frame as Parquet to the shared folder and read it back: ids become stable, lineage is cut, no executor's loss undoes it."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._written_path = path
    # shuffle files of plans that are over go once their plans do
    gc.collect()
    return out


def release(spark: SparkSession) -> None:
    """Let Spark delete the shuffle files of plans that are over now, not when its heap is full."""
    gc.collect()
    spark._jvm.System.gc()


def is_scan(df: DataFrame) -> bool:
    """Whether a frame only reads files, row by row: to read it again is as cheap as to read a copy of it."""
    plan = df._jdf.queryExecution().optimizedPlan()
    kinds = [plan]
    while kinds:
        node = kinds.pop()
        if node.nodeName().split()[0] not in ("Project", "Filter", "Union", "Relation", "LogicalRelation", "LogicalRelationWithTable"):
            return False
        children = node.children()
        kinds += [children.apply(k) for k in range(children.size())]
    return True


def forget(df: DataFrame) -> None:
    """Delete a table of ``written`` that no later plan reads."""
    path = getattr(df, "_written_path", None)
    if path:
        jvm, conf = df.sparkSession._jvm, df.sparkSession._jsc.hadoopConfiguration()
        place = jvm.org.apache.hadoop.fs.Path(path)
        place.getFileSystem(conf).delete(place, True)


def with_row_id(df: DataFrame, name: str = "id", stable: bool = True) -> DataFrame:
    """A surrogate id for each row; written once if it has to stay the same in later plans."""
    out = df.withColumn(name, F.monotonically_increasing_id())
    return written(out, "rows") if stable else out


def rows_at(df: DataFrame, i: int, name: str = "id") -> DataFrame:
    return df.where(F.col(name) == i)


def rows_before(df: DataFrame, i: int, name: str = "id") -> DataFrame:
    return df.where(F.col(name) < i)


def family(kind: T.DataType) -> str:
    """Types of one family compare with each other; different families never do."""
    if isinstance(kind, T.ByteType | T.ShortType | T.IntegerType | T.LongType):
        return "integer"
    if isinstance(kind, T.FloatType | T.DoubleType):
        return "double"
    if isinstance(kind, T.DecimalType):
        return "decimal"
    if isinstance(kind, T.StringType | T.VarcharType | T.CharType):
        return "string"
    if isinstance(kind, T.ArrayType):
        return f"array<{family(kind.elementType)}>"
    if isinstance(kind, T.MapType):
        return f"map<{family(kind.keyType)},{family(kind.valueType)}>"
    if isinstance(kind, T.StructType):
        return f"struct<{','.join(family(f.dataType) for f in kind.fields)}>"
    return kind.simpleString()


def families(df: DataFrame) -> dict[str, str]:
    return {f.name: family(f.dataType) for f in df.schema.fields}


def _plain(c: Column, kind: T.DataType, inside: bool) -> Column:
    """A value in the widest type of its family; ``inside`` others, times are numbers or text, which JSON keeps whole."""
    if isinstance(kind, T.ByteType | T.ShortType | T.IntegerType | T.LongType):
        return c.cast("bigint")
    if isinstance(kind, T.FloatType | T.DoubleType):
        return c.cast("double") + F.lit(0.0)
    if isinstance(kind, T.DecimalType):
        return c.cast(T.DecimalType(38, 18) if kind.precision - kind.scale <= 20 else T.DecimalType(38, kind.scale))
    if isinstance(kind, T.ArrayType):
        return F.transform(c, lambda x: _plain(x, kind.elementType, True))
    if isinstance(kind, T.MapType):
        return F.array_sort(F.transform(F.map_entries(c), lambda x: F.struct(_plain(x["key"], kind.keyType, True).alias("k"), _plain(x["value"], kind.valueType, True).alias("v"))))
    if isinstance(kind, T.StructType):
        # fields go by place: types of one family compare whatever their fields are called
        return F.when(c.isNotNull(), F.struct(*[_plain(c.getField(f.name), f.dataType, True).alias(f"f{k}") for k, f in enumerate(kind.fields)]))
    if inside and isinstance(kind, T.TimestampType):
        return F.unix_micros(c)
    if inside and isinstance(kind, T.TimestampNTZType):
        return c.cast("string")
    return c


def canonical(df: DataFrame, column: str) -> Column:
    """The value in the widest type of its family, inside arrays, structs and maps as well; -0.0 becomes 0.0, maps become sorted entries."""
    return _plain(F.col(f"`{column}`"), df.schema[column].dataType, False)


def token(df: DataFrame, column: str) -> Column:
    """The canonical value as text that is equal exactly when the values are; null stays null."""
    value = canonical(df, column)
    kind = df.schema[column].dataType
    if isinstance(kind, T.ArrayType | T.StructType | T.MapType):
        return F.when(value.isNotNull(), F.to_json(F.struct(value.alias("v"))))
    if isinstance(kind, T.BinaryType):
        return F.hex(value)
    if isinstance(kind, T.TimestampType):
        return F.unix_micros(value).cast("string")
    return value.cast("string")


def distinct_projection(df: DataFrame, columns: list[str]) -> DataFrame:
    """The set of value vectors of some columns."""
    return df.select(*[F.col(f"`{c}`") for c in columns]).distinct()


def normalised(df: DataFrame, columns: list[str]) -> DataFrame:
    """``df`` with text columns trimmed and in lower case, for matching that ignores both."""
    return df.withColumns({c: F.lower(F.trim(F.col(c))) for c in columns})
