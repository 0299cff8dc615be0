"""Homomorphic multiset fingerprints of documents, in DataFrame functions only.

Each paragraph (line) is hashed to a wide vector; a document's fingerprint is the
sum of its paragraphs' vectors, lane by lane, modulo a power of two.  So the
order of paragraphs does not matter, a paragraph is inserted or deleted by adding
or subtracting its vector, and equal texts have equal fingerprints.

A vector has two parts: EQUALITY lanes of 32 bits hashed from the paragraph's
SHA-256 digest, and SIGN lanes of 20 bits that sum one random bit for each of the
paragraph's clauses.  From the second part, the inner product of two clause
multisets is estimated, and with it their likeness 2<a,b> / (<a,a> + <b,b>).

Texts of ordinary length are exploded into paragraphs and clauses, whose lanes are
summed by a hash aggregate; texts of more than LONG characters, whose sums could
leave their fields, are summed in their row with a mask after each step.

Rows: a null text is an empty one (one empty paragraph, no clauses; two texts
without clauses are alike 1 if their lanes are equal, else 0).  Null doc_ids come
first in the order, repeated doc_ids are ordered by their texts.  Extra columns
are ignored.  An empty table gives an empty result; in a table of one row, the
next document is the row itself.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .shared import partitions

EQUALITY = 16
SEEDS = (17, 71)
FIELD = 21
# three lanes of 20 bits in a long, each with a spare bit for the carry
ONES = 1 | 1 << FIELD | 1 << 2 * FIELD
LANES = (2**20 - 1) * ONES
MOST_QUANTILES = 256
LONG = 2**20
CLAUSE = r"[.!?,;:|\n]+"


def _total(items: Column, value: Callable[[Column], Column], mask: int) -> Column:
    """The sum over an array, lane by lane modulo what the mask keeps."""
    return F.aggregate(items, F.lit(0).cast("long"), lambda a, x: (a + value(x)).bitwiseAND(F.lit(mask)))


def _hash(items: Column, seed: int) -> Column:
    return F.transform(items, lambda c: F.xxhash64(c, F.lit(seed)))


def equality_lanes(text: Column) -> Column:
    digests = F.transform(F.split(text, "\n"), lambda p: F.sha2(p, 256))
    return F.array(*[_total(_hash(digests, j), lambda h: h.bitwiseAND(F.lit(0xFFFFFFFF)), 0xFFFFFFFF) for j in range(EQUALITY)])


def _bits(shift: int) -> Callable[[Column], Column]:
    return lambda h: F.shiftrightunsigned(h, shift).bitwiseAND(F.lit(ONES))


def sign_lanes(text: Column) -> Column:
    """The packed sums of the clauses' random bits, then the number of clauses."""
    clauses = F.filter(F.transform(F.split(text, CLAUSE), lambda c: F.trim(c)), lambda c: c != "")
    out = [_total(_hash(clauses, seed), _bits(j), LANES) for seed in SEEDS for j in range(FIELD)]
    return F.array(*out, F.size(clauses).cast("long"))


def vector(text: Column) -> Column:
    """All lanes of a text: EQUALITY lanes, packed SIGN lanes, number of clauses."""
    return F.concat(equality_lanes(text), sign_lanes(text))


def _combined(a: Column, b: Column, sign: int) -> Column:
    last = EQUALITY + FIELD * len(SEEDS)

    def lane(x: Column, y: Column, i: Column) -> Column:
        packed = F.when(F.lit(sign) > 0, x + y).otherwise(F.lit(LANES + ONES) - y + x)
        return F.when(i < EQUALITY, F.pmod(x + y * sign, F.lit(1 << 32))).when(i < last, packed.bitwiseAND(F.lit(LANES))).otherwise(x + y * sign)

    return F.transform(F.sequence(F.lit(0), F.lit(last)), lambda i: lane(F.get(a, i), F.get(b, i), i))


def inserted(document: Column, paragraphs: Column) -> Column:
    """The vector of a document after paragraphs with this vector came in."""
    return _combined(document, paragraphs, 1)


def deleted(document: Column, paragraphs: Column) -> Column:
    """The vector of a document after paragraphs with this vector went out."""
    return _combined(document, paragraphs, -1)


def as_text(lanes: Column) -> Column:
    return F.concat_ws("", F.transform(lanes, lambda x: F.lpad(F.hex(x), 16, "0")))


def signs(lanes: Column) -> Column:
    """The centred SIGN lanes, as doubles."""
    n = F.element_at(lanes, -1)
    packed = F.slice(lanes, EQUALITY + 1, FIELD * len(SEEDS))
    return F.flatten(F.transform(packed, lambda x: F.array(*[(F.shiftrightunsigned(x, FIELD * k).bitwiseAND(F.lit(2**20 - 1)) * 2 - n).cast("double") for k in range(3)])))


def _dot(a: Column, b: Column) -> Column:
    return F.aggregate(F.zip_with(a, b, lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)


def likeness(a: Column, b: Column, lanes_a: Column, lanes_b: Column) -> Column:
    """From 0 to 1, of two fingerprints given their signs() and their lanes."""
    whole = _dot(a, a) + _dot(b, b)
    return F.when(lanes_a == lanes_b, F.lit(1.0)).when(whole == 0, F.lit(0.0)).otherwise(F.least(F.lit(1.0), F.greatest(F.lit(0.0), _dot(a, b) * 2 / whole)))


def _ordered(docs: DataFrame) -> tuple:
    """Rows in order of doc_id inside each bucket, and a window over them.

    Buckets are ranges of doc_id of about equal size; each also holds, marked as a
    ghost, a copy of the row after its last one, so windows never cross buckets.
    """
    spark = docs.sparkSession
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"), F.coalesce(F.col("doc_id").cast("long"), F.lit(-(2**63))).alias("k"))
    n = max(partitions(spark), 1)
    q = min(n, MOST_QUANTILES)
    bounds = docs.agg(F.percentile_approx("k", F.array(*[F.lit(i / q) for i in range(1, q)]) if q > 1 else F.array(F.lit(0.5)), 20000)).first()[0]
    bounds = sorted(set(bounds or []))
    low = F.array(*[F.lit(x) for x in bounds]) if bounds else F.array().cast("array<long>")
    bucket = F.size(F.filter(low, lambda x: x <= F.col("k"))).cast("long")
    inside = -(-n // MOST_QUANTILES)
    if inside > 1 and len(bounds) > 1:
        # evenly cut ranges between two quantiles
        lo, hi = F.get(low, (bucket - 1).cast("int")), F.get(low, bucket.cast("int"))
        bucket = bucket * inside + F.coalesce(F.floor((F.col("k") - lo).cast("double") / (hi - lo).cast("double") * inside), F.lit(0)).cast("long")
    docs = docs.withColumn("bucket", bucket)
    first = docs.groupBy("bucket").agg(F.min("k").alias("k")).orderBy("bucket").collect()  # one row for each bucket
    to = [(first[i].k, first[i - 1].bucket) for i in range(len(first))]
    home = spark.createDataFrame(to, "k long, bucket long") if to else spark.createDataFrame([], "k long, bucket long")
    ghosts = docs.select("k", "text").join(F.broadcast(home), "k").groupBy("k", "bucket").agg(F.min("text").alias("text"))
    rows = docs.select("bucket", F.lit(False).alias("ghost"), "k", "doc_id", "text").unionByName(ghosts.select("bucket", F.lit(True).alias("ghost"), "k", F.lit(None).cast("long").alias("doc_id"), "text"))
    return rows.repartition(n, "bucket"), Window.partitionBy("bucket").orderBy("ghost", "k", "text")


def _summed(texts: DataFrame, keys: list[str]) -> DataFrame:
    """(keys, v): vector() of the column t of each row, by exploding it; the keys tell rows apart."""
    lines = texts.select(*keys, F.explode(F.split("t", "\n")).alias("p"))
    clauses = lines.select(*keys, F.sha2("p", 256).alias("d"), F.posexplode(F.split("p", CLAUSE)).alias("at", "c"))
    clause = F.trim("c")
    rows = clauses.select(*keys, "d", (F.col("at") == 0).alias("head"), (clause != "").alias("some"), *[F.xxhash64(clause, F.lit(seed)).alias(f"h{i}") for i, seed in enumerate(SEEDS)])
    zero = F.lit(0).cast("long")
    sums = [F.sum(F.when(F.col("head"), F.xxhash64("d", F.lit(j)).bitwiseAND(F.lit(0xFFFFFFFF))).otherwise(zero)).alias(f"e{j}") for j in range(EQUALITY)]
    sums += [F.sum(F.when(F.col("some"), F.shiftrightunsigned(f"h{i}", j).bitwiseAND(F.lit(ONES))).otherwise(zero)).alias(f"s{i}_{j}") for i in range(len(SEEDS)) for j in range(FIELD)]
    out = rows.groupBy(*keys).agg(*sums, F.sum(F.when(F.col("some"), F.lit(1).cast("long")).otherwise(zero)).alias("n"))
    lanes = [F.col(f"e{j}").bitwiseAND(F.lit(0xFFFFFFFF)) for j in range(EQUALITY)] + [F.col(f"s{i}_{j}").bitwiseAND(F.lit(LANES)) for i in range(len(SEEDS)) for j in range(FIELD)]
    return out.select(*keys, F.array(*lanes, F.col("n")).alias("v"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """(doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next) of every row of ``docs`` (doc_id, text)."""
    rows, w = _ordered(docs)
    n, half = F.char_length("text"), F.floor(F.char_length("text") / 2).cast("int")
    rows = rows.withColumns({"next": F.lead("text").over(w), "r": F.row_number().over(w)})
    edited = F.concat(F.col("text").substr(F.lit(1), n - half), F.coalesce("next", F.lit("")).substr(F.lit(1), half))
    rows = rows.select("bucket", "ghost", "k", "r", "doc_id", n.cast("long").alias("n_chars"), F.explode(F.array(F.struct(F.lit(0).alias("which"), F.col("text").alias("t")), F.struct(F.lit(1).alias("which"), edited.alias("t")))).alias("x"))
    rows = rows.select("bucket", "ghost", "k", "r", "doc_id", "n_chars", "x.which", "x.t")
    rows = rows.withColumn("sha", F.when(F.col("which") == 1, F.sha2("t", 256)))
    keys = ["bucket", "ghost", "k", "r", "doc_id", "n_chars", "which", "sha"]
    size = F.char_length("t")
    both = _summed(rows.where(size <= LONG), keys).unionByName(rows.where(size > LONG).select(*keys, vector(F.col("t")).alias("v")))
    one = both.groupBy("bucket", "ghost", "k", "r", "doc_id", "n_chars").agg(F.max(F.when(F.col("which") == 0, F.col("v"))).alias("v"), F.max(F.when(F.col("which") == 1, F.col("v"))).alias("ve"), F.max("sha").alias("edited_sha256"))
    one = one.withColumn("vn", F.lead("v").over(Window.partitionBy("bucket").orderBy("r"))).where(~F.col("ghost"))
    one = one.withColumns({"s": signs(F.col("v")), "se": signs(F.col("ve")), "sn": signs(F.col("vn"))})
    return one.select(
        "doc_id", "n_chars", "edited_sha256", as_text(F.col("v")).alias("fingerprint"), as_text(F.col("ve")).alias("edited_fingerprint"),
        likeness(F.col("s"), F.col("se"), F.col("v"), F.col("ve")).alias("near_edited"), likeness(F.col("s"), F.col("sn"), F.col("v"), F.col("vn")).alias("near_next"),
    )
