"""Secret scan: candidates filtered by a random forest, in DataFrame functions only.

Candidates are all values of at least LEAST_VALUE characters after an assignment or
a word such as bearer, whatever they are made of, and all other runs of at least
LEAST key characters; what is no secret among them is left to the forest.  Their
features are length, character transitions (changes of class, share of common
letter pairs), the share that dictionary words cover, signs of a path, and the
words beside them.  The forest is trained from labelled findings (a table of
before, candidate, after, label; without one, LABELLED_ROWS findings in the formats
listed in labelled_findings are made from hashes) and compiled to CASE expressions,
so that scoring is a part of the plan.  All of a document's candidates are handled
in its row: no shuffle.  Runs are matched without backtracking, so a text costs time
in proportion to its length.

Rows: null or empty text has no candidates.  A null doc_id is kept.  Repeated
rows are scanned each.  Extra columns are ignored.  An empty table gives an empty
result.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .shared import forget, written

LEAST, LEAST_VALUE = 16, 8
SPOKEN = r"(?i:\b(?:bearer|password|passwd|pwd|secret|token|api.?key))\s{1,2}"
LEAD = rf"(?:[=:](?!//)\s{{0,3}}|{SPOKEN})"
QUOTED = rf"[\"'`][^\s\"'`]{{{LEAST_VALUE},}}+"
BARE = rf"[^\s\"'`<>(){{}}\[\],;&]{{{LEAST_VALUE},}}+"
CANDIDATE = rf"{LEAD}(?:{QUOTED}|{BARE})|[A-Za-z0-9+/_-]{{{LEAST},}}+={{0,2}}"
NEAR = 48
TREES, TREE_DEPTH, SEED = 15, 7, 11
LABELLED_ROWS = 5000
SHARE = 0.5
BLOCK = 256

# fixed values: frequent letter pairs, words of identifiers and prose, words that stand beside secrets or examples
PAIRS = "th he in er an re on at en nd ti es or te of ed is it al ar st to nt ng se ha as ou io le ve co me de hi ri ro ic ne ea ra ce li ch ll be ma si om ur".split()
DICTIONARY = "about account action address admin after again array asset author backup before between block build button cache change class client color column common component config content context control count create data date default delete design detail device document domain download email error event example export feature field file filter first folder format function global group handler header height history home http https image import index info input item json key label language layout level library line link list local login main manager message method model module month name network node number object option order package page parent password path photo picture plugin point post product profile project public query random read release report request result right sample screen script search section select server service session setting size source start state static status storage string style system table target template test text theme title token type update upload user utils value version video view width window with word world".split()
SIGNS = "key token secret passw auth bearer credential private apikey signature".split()
EXAMPLES = "example sample dummy placeholder your fake changeme".split()
PLAIN = "commit revision checksum sha1 sha256 md5 digest order invoice tracking isbn phone build hash serial".split()

KNOWN = ["AKIA", "ASIA", "ghp_", "gho_", "glpat-", "sk-", "xoxb-", "xoxp-", "AIza", "eyJ"]
PRINTABLE = [chr(k) for k in range(33, 127)]

FEATURES = ["length", "transitions", "pairs", "dictionary", "digits", "upper", "distinct", "hex", "only_digits", "uuid", "path", "quoted", "assigned", "sign_near", "example_near", "plain_near", "letters_only", "marks", "known", "address", "spoken"]


def _share(count: Column, whole: Column) -> Column:
    return count.cast("double") / F.greatest(whole, F.lit(1)).cast("double")


def _flag(condition: Column) -> Column:
    return F.when(condition, F.lit(1.0)).otherwise(F.lit(0.0))


def _any_of(words: list[str]) -> str:
    """A pattern of any of these words, the longest first, chosen by the first letter."""
    return "|".join(f"{a}(?:{'|'.join(sorted((w[1:] for w in words if w[0] == a), key=len, reverse=True))})" for a in sorted({w[0] for w in words}))


def features(before: Column, c: Column, after: Column) -> Column:
    """The features of one candidate, as an array of doubles in the order of FEATURES."""
    n = F.char_length(c)
    near, small = F.lower(before), F.lower(c)
    return F.array(
        n.cast("double"),
        _share(F.regexp_count(c, F.lit(r"(?<=[0-9])(?=[^0-9])|(?<=[^0-9])(?=[0-9])|(?<=[a-z])(?=[A-Z])|(?<=[A-Z])(?=[a-z])")), n - 1),
        _share(F.regexp_count(small, F.lit(f"(?={'|'.join(PAIRS)})")), n - 1),
        _share(n - F.char_length(F.regexp_replace(small, _any_of([w for w in DICTIONARY if len(w) > 3]), "")), n),
        _share(F.regexp_count(c, F.lit("[0-9]")), n),
        _share(F.regexp_count(c, F.lit("[A-Z]")), n),
        _share(F.size(F.filter(F.array(*[F.lit(x) for x in PRINTABLE]), lambda x: F.contains(c, x))), n),
        _flag(c.rlike("^[0-9a-fA-F]+$")),
        _flag(c.rlike("^[0-9_-]+$")),
        _flag(c.rlike("^[0-9a-fA-F]{8}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{4}-[0-9a-fA-F]{12}$")),
        _flag(before.rlike(r"(https?://\S*|[/\\.])$") | (F.regexp_count(c, F.lit("/")) > 2) | after.rlike(r"^\.[a-z]{2,4}\b")),
        _flag(before.rlike("[\"'`]$")),
        _flag(before.rlike("[=:]\\s{0,3}[\"'`]?$")),
        _flag(near.rlike(f"({'|'.join(SIGNS)})\\W*\\w*\\W{{0,6}}$")),
        _flag(near.rlike("|".join(EXAMPLES)) | c.rlike(f"(?i)({'|'.join(EXAMPLES)}|x{{5,}}|0{{6,}}|123456)")),
        _flag(near.rlike(f"({'|'.join(PLAIN)})\\W*$")),
        _flag(c.rlike("^[A-Za-z]+$")),
        _share(F.regexp_count(c, F.lit("[^A-Za-z0-9]")), n),
        _flag(c.rlike(f"^({'|'.join(KNOWN)})")),
        _flag(c.rlike(r"@|^//|://|^[0-9:.,+-]+Z?$")),
        _flag(before.rlike(f"{SPOKEN}[\"'`]?$")),
    )


def labelled_findings(spark: SparkSession, rows: int = LABELLED_ROWS, seed: str = "finding") -> DataFrame:
    """(before, candidate, after, label): findings made from hashes, about half of them secrets; other seeds give other ones.

    Secrets: hex, base64, base62 and base32 keys of 8 to 48 characters, passwords of
    words, digits and marks, all after an assignment or a sign word; keys with a
    provider's prefix anywhere.  Not secrets: hashes of commits and files, numbers,
    UUIDs, identifiers, words and runs of syllables in prose, words after a sign word
    or a colon, placeholders, paths, addresses, times, very long runs, embedded data.
    """
    made = spark.range(rows).select("id", F.sha2(F.concat(F.lit(f"{seed}-"), F.col("id").cast("string")), 512).alias("h"))
    made = made.select("*", F.base64(F.unhex("h")).alias("bits"), F.regexp_replace("h", "[^0-9]", "").alias("digits"))
    made = made.select("*", F.regexp_replace("bits", "[+/=]", "").alias("base62"))
    h, bits, digits, base62 = (F.col(c) for c in ("h", "bits", "digits", "base62"))
    draw = lambda k, n: F.pmod(F.xxhash64(F.lit(seed), "id", F.lit(k)), F.lit(n)).cast("int")
    pick = lambda k, *x: F.element_at(F.array(*[F.lit(v) for v in x]), draw(k, len(x)) + 1)
    word = lambda k: pick(k, *DICTIONARY)
    syllables = lambda k, n: F.concat(*[pick(k + i, *PAIRS) for i in range(n)])
    size = 20 + draw(7, 29)
    number = F.lpad(digits.substr(1, 19), 19, "7")
    letters = F.translate(base62, "0123456789", "qXzKvJwPyB")
    base32 = F.upper(F.regexp_replace(F.translate(base62, "0189", "ABCD"), "[^A-Za-z2-7]", ""))
    prose = F.concat(word(20), F.lit(" "), word(21), F.lit(" "))
    secret = F.concat(prose, pick(1, 'token = "', 'api_key: "', 'password="', "Authorization: Bearer ", "secret = '", "aws_secret_access_key = ", "auth_token=", 'TOKEN = "', "private key: ", 'client_secret: "', "passwd=", 'credentials: "', "password is: "))
    plain = F.concat(prose, pick(2, "commit ", "revision ", "sha1: ", "", "see ", "order ", "checksum ", "md5 = ", "the ", "sha256:"))
    place = F.concat(F.lit("https://"), word(22), F.lit(".org/"), word(23), F.lit("/"))
    known = F.concat(pick(3, *KNOWN[:-1]), F.lit(""))
    colon = F.concat(prose, pick(4, "note: ", "color:", "size=", "name: ", "see: ", "type=", "title: ", "at: ", "from: "))
    password = F.concat(F.initcap(word(31)), digits.substr(F.lit(1), 1 + draw(32, 4)), pick(33, "!", "&", "#", "$x", "@", "?", "_Q", "-"), F.initcap(word(34)).substr(F.lit(1), 1 + draw(35, 5)), pick(36, "!", "3", "%", "7?"))
    odd = F.concat(F.lower(letters).substr(F.lit(1), 5 + draw(37, 4)), digits.substr(F.lit(1), 1 + draw(38, 3)), F.lower(letters).substr(F.lit(20), 2 + draw(39, 3)))
    uuid = F.regexp_replace(h.substr(1, 32), "^(.{8})(.{4})(.{4})(.{4})(.{12})$", "$1-$2-$3-$4-$5")
    kinds = [
        (secret, F.lower(h).substr(F.lit(1), pick(8, 16, 32, 40, 64)), 1),
        (secret, base62.substr(F.lit(1), size), 1),
        (secret, bits.substr(F.lit(1), size), 1),
        (secret, F.upper(h).substr(F.lit(1), pick(8, 32, 40)), 1),
        (secret, base62.substr(F.lit(1), 8 + draw(9, 9)), 1),
        (secret, letters.substr(F.lit(1), 12 + draw(10, 28)), 1),
        (secret, F.lower(letters).substr(F.lit(1), 16 + draw(10, 20)), 1),
        (secret, base32.substr(F.lit(1), 16 + draw(11, 16)), 1),
        (secret, password, 1),
        (secret, odd, 1),
        (secret, F.concat(word(40), word(41), word(42), word(43)), 1),
        (secret, F.concat(word(40), F.lit("-"), word(41), F.lit("-"), word(42), F.lit("-"), digits.substr(1, 3)), 1),
        (prose, F.concat(known, base62.substr(F.lit(1), size)), 1),
        (prose, F.concat(known, letters.substr(F.lit(1), size)), 1),
        (prose, F.concat(known, F.lower(letters).substr(F.lit(1), size)), 1),
        (prose, F.concat(F.lit("AKIA"), base32.substr(1, 16)), 1),
        (plain, F.lower(h).substr(F.lit(1), pick(12, 32, 40, 64)), 0),
        (plain, number.substr(F.lit(1), 16 + draw(13, 4)), 0),
        (plain, uuid, 0),
        (place, F.concat_ws("-", word(24), word(25), word(26), (draw(14, 900) + 100).cast("string")), 0),
        (plain, F.concat(word(24), F.initcap(word(25)), F.initcap(word(26)), F.lit("2")), 0),
        (plain, F.concat_ws("_", word(24), word(25), word(26), word(27)), 0),
        (secret, F.concat(F.lit("your-"), word(24), pick(15, "-example-123456", "-here", "-goes-here", "-placeholder")), 0),
        (secret, pick(16, "changeme", "undefined", "required", "example123456", "xxxxxxxxxxxx", "placeholder", "<hidden>", "********", "${TOKEN}", "00000000"), 0),
        (place, F.concat_ws("/", word(24), word(25), word(26), h.substr(1, 8)), 0),
        (prose, syllables(50, 9), 0),
        (prose, syllables(50, 12), 0),
        (prose, F.initcap(syllables(50, 10)), 0),
        (prose, F.upper(syllables(50, 10)), 0),
        (F.concat(prose, pick(17, "password ", "the token ", "secret ", "bearer ", "api key ")), pick(18, "required", "expected", "is-missing", "protected", "generation", "validation", "necessary", "manager."), 0),
        (colon, F.concat(word(24), word(25)), 0),
        (colon, syllables(50, 5), 0),
        (colon, F.concat(pick(19, "/usr/", "./", "/home/", "C:\\"), word(24), F.lit("/"), word(25), F.lit("."), pick(60, "py", "txt", "html")), 0),
        (colon, F.concat(word(24), F.lit("."), word(25), F.lit("@"), word(26), F.lit(".org")), 0),
        (colon, F.concat(digits.substr(1, 2), F.lit(":"), digits.substr(3, 2), F.lit(":"), digits.substr(5, 2), F.lit("."), digits.substr(7, 3)), 0),
        (colon, number.substr(F.lit(1), 8 + draw(61, 10)), 0),
        (colon, F.concat_ws("-", word(24), word(25), word(26)), 0),
        (prose, F.repeat(pick(63, "x", "=", "-", "ab", "ha", "0", "_"), 20 * F.pow(F.lit(4), draw(64, 4)).cast("int")), 0),
        (prose, F.repeat(syllables(50, 9), F.pow(F.lit(4), draw(64, 4)).cast("int") + 1), 0),
        (F.concat(prose, F.lit("data:image/png;base64,")), F.repeat(bits, F.pow(F.lit(4), draw(64, 3)).cast("int") + 1), 0),
    ]
    kind = F.pmod(F.col("id"), F.lit(len(kinds)))
    pickk = lambda i: F.coalesce(*[F.when(kind == k, kinds[k][i] if i < 2 else F.lit(kinds[k][i])) for k in range(len(kinds))])
    return made.select(pickk(0).alias("before"), pickk(1).alias("candidate"), pick(62, " ", '"', "\n", ".", "").alias("after"), pickk(2).alias("label"))


def _compiled(lines: list[str], f: Column, at: int = 0) -> tuple[Column, int]:
    """The expression of a printed subtree that begins at a line, and the line after it."""
    line = lines[at].strip()
    if line.startswith("Predict:"):
        return F.lit(float(line.split()[1])), at + 1
    feature, limit = re.match(r"If \(feature (\d+) <= ([-\d.E]+)\)", line).groups()
    left, at = _compiled(lines, f, at + 1)
    right, at = _compiled(lines, f, at + 1)
    return F.when(F.get(f, F.lit(int(feature))) <= float(limit), left).otherwise(right), at


class Forest:
    """A trained random forest; ``votes`` is the share of trees that call a candidate a secret."""

    def __init__(self, trees: list[list[str]]) -> None:
        self.trees = trees

    def votes(self, f: Column) -> Column:
        total = F.lit(0.0)
        for lines in self.trees:
            total = total + _compiled(lines, f)[0]
        return total / float(len(self.trees))


def train(findings: DataFrame) -> Forest:
    """From labelled findings (before, candidate, after, label); rows with a null are left out."""
    from pyspark.ml.classification import RandomForestClassifier
    from pyspark.ml.functions import array_to_vector

    rows = findings.dropna(subset=["before", "candidate", "after", "label"])
    rows = rows.select(features(F.col("before"), F.col("candidate"), F.col("after")).alias("f"), F.col("label").cast("double").alias("label"))
    # features are made once, and in one order: the same findings give the same forest
    made = written(rows, "findings")
    model = RandomForestClassifier(numTrees=TREES, maxDepth=TREE_DEPTH, seed=SEED, featureSubsetStrategy="sqrt").fit(made.repartition(1).sortWithinPartitions("label", "f").select(array_to_vector("f").alias("features"), "label"))
    forget(made)
    return Forest([t.toDebugString.split("\n")[1:] for t in model.trees])


#: Columns that a scan adds while it runs; their names are not used otherwise.
_OWN = "__secret_scan_"


def _in_row(docs: DataFrame, forest: Forest) -> DataFrame:
    """``docs`` with pieces, candidates (value, what leads to it, start, words beside it) and their votes."""
    col = lambda name: F.col(_OWN + name)
    docs = docs.withColumn(_OWN + "found", F.regexp_extract_all("text", F.lit(CANDIDATE), F.lit(0)))
    pieces = F.when(F.size(col("found")) > 0, F.split("text", CANDIDATE)).otherwise(F.array("text"))
    docs = docs.withColumn(_OWN + "pieces", pieces).withColumn(_OWN + "found", F.coalesce(col("found"), F.array().cast("array<string>")))
    lengths = F.zip_with(col("found"), F.slice(col("pieces"), F.lit(1), F.size(col("found"))), lambda c, p: (F.char_length(c) + F.char_length(p)).cast("long"))
    docs = docs.withColumn(_OWN + "lengths", lengths)
    add = lambda x: F.aggregate(x, F.lit(0).cast("long"), lambda a, b: a + b)
    sums = F.transform(F.sequence(F.lit(0), F.floor((F.size(col("lengths")) - 1) / BLOCK).cast("int")), lambda b: add(F.slice(col("lengths"), b * BLOCK + 1, F.lit(BLOCK))))
    docs = docs.withColumn(_OWN + "blocks", F.when(F.size(col("lengths")) > BLOCK, sums).otherwise(F.array().cast("array<long>")))

    def begin(i: Column) -> Column:
        block = F.floor(i / BLOCK).cast("int")
        return add(F.slice(col("blocks"), F.lit(1), block)) + add(F.slice(col("lengths"), block * BLOCK + 1, i % BLOCK)) + F.char_length(F.get(col("pieces"), i))

    def context(c: Column, i: Column) -> Column:
        value = F.regexp_replace(c, rf"^{LEAD}[\"'`]?", "")
        lead = F.substring(c, F.lit(1), F.char_length(c) - F.char_length(value))
        before = F.concat(F.coalesce(F.get(col("found"), i - 1), F.lit("")), F.get(col("pieces"), i), lead)
        return F.struct(value.alias("candidate"), lead.alias("lead"), (begin(i) + F.char_length(lead)).alias("start"), F.substring(before, -NEAR, NEAR).alias("before"), F.substring(F.get(col("pieces"), i + 1), 1, NEAR).alias("after"))

    docs = docs.withColumn(_OWN + "context", F.transform(col("found"), context))
    docs = docs.withColumn(_OWN + "features", F.transform(col("context"), lambda x: features(x["before"], x["candidate"], x["after"])))
    return docs.withColumn(_OWN + "votes", F.transform(col("features"), forest.votes))


def findings(docs: DataFrame, forest: Forest) -> DataFrame:
    """(doc_id, start, length, preview, votes, is_secret) of every candidate of ``docs`` (doc_id, text); start counts characters from 0."""
    rows = _in_row(docs.select("doc_id", "text"), forest).where(F.size(_OWN + "found") > 0)
    rows = rows.select("doc_id", F.explode(F.arrays_zip(F.col(_OWN + "context").alias("context"), F.col(_OWN + "votes").alias("votes"))).alias("x"))
    c = F.col("x.context.candidate")
    return rows.select("doc_id", F.col("x.context.start").alias("start"), F.char_length(c).cast("long").alias("length"), F.concat(F.substring(c, 1, 4), F.lit("…")).alias("preview"), F.col("x.votes").alias("votes"), (F.col("x.votes") >= SHARE).alias("is_secret"))


def redact(docs: DataFrame, forest: Forest, mark: str = "[SECRET]") -> DataFrame:
    """``docs`` with every secret in text replaced by a mark and n_chars, if there, counted anew; all rows and columns stay."""
    rows = _in_row(docs, forest)
    found, votes, pieces, context = (F.col(_OWN + x) for x in ("found", "votes", "pieces", "context"))
    secret = F.zip_with(found, F.zip_with(context, votes, lambda x, v: F.struct(x["lead"].alias("lead"), v.alias("votes"))), lambda c, x: F.when(x["votes"] >= SHARE, F.concat(x["lead"], F.lit(mark))).otherwise(c))
    text = F.concat(F.concat_ws("", F.zip_with(F.slice(pieces, F.lit(1), F.size(found)), secret, lambda p, c: F.concat(p, c))), F.element_at(pieces, -1))
    changed = F.exists(votes, lambda v: v >= SHARE)
    out = rows.withColumn(_OWN + "text", F.when(changed, text).otherwise(F.col("text")))
    new = F.col(_OWN + "text")
    columns = [new.alias("text") if c == "text" else F.when(changed, F.char_length(new).cast("long")).otherwise(F.col("n_chars")).alias("n_chars") if c == "n_chars" else F.col(f"`{c}`") for c in docs.columns]
    return out.select(*columns)
