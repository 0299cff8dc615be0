"""Exact near-duplicate embeddings by dual traversal of cover trees.

Unit vectors with a cosine of at least THRESHOLD are at most a fixed distance
apart.  Vectors of one label are dealt to cells (nearest of a bounded number of
pivots) and chunks of bounded size; pairs of chunks that their covering radii do
not keep apart are tasks.  A task builds a cover tree over each chunk (nested
levels whose radii halve), goes down both at once, drops node pairs that are
farther apart than the threshold and both radii, counts node pairs that lie
wholly inside the threshold at once, and verifies pairs of vectors exactly.  It
returns for each vector its number of links and a spanning forest, so linked
pairs are never rows of a table.  Equal vectors are one vector with a weight.

Rows: vectors that are null, empty, zero or hold null or non-finite components,
and vectors with a null label or vec_id, have no links and are their own
component.  Vectors of different lengths never link.  Repeated vec_ids are rows
of their own with equal ids: each has the links of its own vector, counts as another
vector, and shares a component with what either links to.  Extra columns are ignored.  An empty table gives an
empty result.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .components import components
from .shared import forget, written

THRESHOLD = 0.93
CHUNK = 2000
PIVOTS, LARGE_LABELS = 32, 256
DEEPEST = 14
PAIRS_AT_ONCE = 100_000
SLACK = 1e-9


class CoverTree:
    """Nodes in levels: node k has a centre, children, and the radius that its points really need."""

    def __init__(self, points: np.ndarray) -> None:
        self.points = points
        self.centre, self.radius, self.children, self.members = [], [], [], []
        self._build(np.arange(len(points)), 0, 0)
        self.centre, self.radius = np.array(self.centre), np.array(self.radius)

    def _node(self, centre: int, members: np.ndarray) -> int:
        self.centre.append(centre)
        far = np.linalg.norm(self.points[members] - self.points[centre], axis=1).max() if len(members) > 1 else 0
        self.radius.append(float(far))
        self.children.append(np.zeros(0, dtype=np.int64))
        self.members.append(members)
        return len(self.centre) - 1

    def _build(self, members: np.ndarray, centre: int, level: int) -> int:
        root = self._node(centre, members)
        work = [(root, level)]
        while work:
            node, level = work.pop()
            members = self.members[node]
            if len(members) == 1:
                continue
            level += 1
            # skip levels at which this node would have itself as its only child
            while level < DEEPEST and 2.0 ** (1 - level) >= self.radius[node] > 0:
                level += 1
            if level >= DEEPEST or self.radius[node] == 0:
                self.children[node] = np.array([self._node(int(m), np.array([m])) for m in members])
                continue
            reach, kids, alive = 2.0 ** (1 - level), [], np.ones(len(members), dtype=bool)
            # all distances of a node's points at once: a node holds at most a chunk
            p = self.points[members]
            close = 2 - 2 * (p @ p.T) <= reach * reach
            np.fill_diagonal(close, True)
            at = int(np.flatnonzero(members == self.centre[node])[0])
            while True:
                near = close[at] & alive
                kid = self._node(int(members[at]), members[near])
                kids.append(kid)
                work.append((kid, level))
                alive &= ~near
                at = int(alive.argmax())
                if not alive[at]:
                    break
            self.children[node] = np.array(kids)


def dual_traversal(a: CoverTree, b: CoverTree, limit: float) -> tuple[np.ndarray, np.ndarray, list[tuple[np.ndarray, np.ndarray]]]:
    """Pairs of points that may be within ``limit`` of each other, and pairs of point sets that surely are.

    With ``a`` is ``b``, each pair comes once and no point with itself.
    """
    same = a is b
    one, two = np.array([0]), np.array([0])
    maybe: list[tuple[np.ndarray, np.ndarray]] = []
    whole: list[tuple[np.ndarray, np.ndarray]] = []
    fan_a, fan_b = (np.array([max(len(c), 1) for c in t.children]) for t in (a, b))
    while len(one):
        next_one, next_two = [], []
        size = fan_a[one] * fan_b[two]
        begin = 0
        upto = np.cumsum(size)
        while begin < len(one):
            stop = max(int(np.searchsorted(upto, (upto[begin - 1] if begin else 0) + PAIRS_AT_ONCE, side="right")), begin + 1)
            for x, y, d in _expanded(a, b, one[begin:stop], two[begin:stop], limit, same):
                reach = a.radius[x] + b.radius[y]
                keep = d <= limit + reach + SLACK
                x, y, d, reach = x[keep], y[keep], d[keep], reach[keep]
                leaf = (fan_a[x] == 1) & (fan_b[y] == 1) & (reach == 0)
                own = (x == y) if same else np.zeros(len(x), dtype=bool)
                maybe.append((a.centre[x[leaf & ~own]], b.centre[y[leaf & ~own]]))
                inside = (d + reach <= limit - SLACK) & ~leaf & ~own
                whole += [(a.members[i], b.members[j]) for i, j in zip(x[inside].tolist(), y[inside].tolist(), strict=True)]
                more = ~leaf & ~inside
                next_one.append(x[more])
                next_two.append(y[more])
            begin = stop
        one, two = (np.concatenate(next_one), np.concatenate(next_two)) if next_one else (one[:0], two[:0])
    if not maybe:
        maybe = [(np.zeros(0, dtype=np.int64),) * 2]
    return np.concatenate([m[0] for m in maybe]), np.concatenate([m[1] for m in maybe]), whole


def _expanded(a: CoverTree, b: CoverTree, one: np.ndarray, two: np.ndarray, limit: float, same: bool) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """Pairs of children of node pairs, with the distances of their centres (large products without those surely too far); a node without children stands for itself."""
    xs, ys = [], []
    for i, j in zip(one.tolist(), two.tolist(), strict=True):
        x = a.children[i] if len(a.children[i]) else np.array([i])
        y = b.children[j] if len(b.children[j]) else np.array([j])
        if len(x) * len(y) >= 4096:
            p, q = a.points[a.centre[x]], b.points[b.centre[y]]
            for k in range(0, len(x), max(1, 2_000_000 // len(y))):
                part = slice(k, k + max(1, 2_000_000 // len(y)))
                squares = (p[part] ** 2).sum(1)[:, None] + (q**2).sum(1)[None] - 2 * p[part] @ q.T
                # good to about 1e-8, so what is kept here is measured again
                close = np.sqrt(np.maximum(squares, 0)) <= limit + a.radius[x[part]][:, None] + b.radius[y][None] + 1e-6
                r, c = np.nonzero(close)
                xx, yy = x[part][r], y[c]
                if same and i == j:
                    xx, yy = xx[xx <= yy], yy[xx <= yy]
                yield xx, yy, np.linalg.norm(a.points[a.centre[xx]] - b.points[b.centre[yy]], axis=1)
        else:
            xx, yy = np.repeat(x, len(y)), np.tile(y, len(x))
            if same and i == j:
                xx, yy = xx[xx <= yy], yy[xx <= yy]
            xs.append(xx)
            ys.append(yy)
    if xs:
        x, y = np.concatenate(xs), np.concatenate(ys)
        yield x, y, np.linalg.norm(a.points[a.centre[x]] - b.points[b.centre[y]], axis=1)


def cosine(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return (x * y).sum(1) / (np.sqrt((x * x).sum(1)) * np.sqrt((y * y).sum(1)))


def linked(vectors: np.ndarray, weight: np.ndarray, side: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """For vectors of one chunk (side all true) or of two: links of each vector with the other side, and a label of its forest."""
    unit = vectors / np.linalg.norm(vectors, axis=1, keepdims=True)
    left, right = np.flatnonzero(side), np.flatnonzero(~side)
    single = not len(right)
    a = CoverTree(unit[left])
    b = a if single else CoverTree(unit[right])
    to_b = left if single else right
    i, j, whole = dual_traversal(a, b, math.sqrt(2 - 2 * threshold))
    i, j = left[i], to_b[j]
    count, label = np.zeros(len(vectors), dtype=np.int64), np.arange(len(vectors))
    edges: list[tuple[np.ndarray, np.ndarray]] = []
    for k in range(0, len(i), PAIRS_AT_ONCE):
        x, y = i[k : k + PAIRS_AT_ONCE], j[k : k + PAIRS_AT_ONCE]
        ok = cosine(vectors[x], vectors[y]) >= threshold
        x, y = x[ok], y[ok]
        np.add.at(count, x, weight[y])
        np.add.at(count, y, weight[x])
        edges.append((x, y))
    for x, y in whole:
        x, y = left[x], to_b[y]
        count[x] += weight[y].sum()
        count[y] += weight[x].sum()
        edges += [(x, np.full(len(x), y[0])), (np.full(len(y), x[0]), y)]
    if edges:
        x, y = np.concatenate([e[0] for e in edges]), np.concatenate([e[1] for e in edges])
        while True:
            old = label.copy()
            low = np.minimum(label[x], label[y])
            np.minimum.at(label, x, low)
            np.minimum.at(label, y, low)
            label = label[label]
            if (label == old).all():
                break
    return count, label


def _valid(column: pa.Array) -> list[bytes | None]:
    raw: list[bytes | None] = []
    for x in column:
        v = None
        if x.is_valid and len(x):
            values = x.values
            if not values.null_count:
                v = values.to_numpy(zero_copy_only=False).astype(np.float64)
                if not (np.isfinite(v).all() and v.any()):
                    v = None
                else:
                    v = v + 0.0
        raw.append(None if v is None else v.tobytes())
    return raw


def _vectors(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        yield pa.record_batch([batch.column(0), batch.column(1), pa.array(_valid(batch.column(2)), pa.binary())], names=["vec_id", "label", "raw"])


def _unit(raw: bytes) -> np.ndarray:
    v = np.frombuffer(raw, dtype=np.float64)
    # scaled first, so that no square overflows
    v = v / np.abs(v).max()
    return v / np.linalg.norm(v)


def _celled(pivots: dict[tuple, np.ndarray]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            cell, far = [], []
            for label, raw in zip(batch.column(0).to_pylist(), batch.column(3), strict=True):
                v = np.frombuffer(raw.as_buffer(), dtype=np.float64)
                p = pivots.get((label, len(v)))
                if p is None:
                    cell.append(0)
                    far.append(2.0)
                else:
                    d = np.linalg.norm(p - _unit(raw.as_py()), axis=1)
                    cell.append(int(d.argmin()))
                    far.append(float(d.min()))
            yield pa.record_batch([*batch.columns, pa.array(cell, pa.int32()), pa.array(far, pa.float64())], names=[*batch.schema.names, "cell", "far"])

    return run


PARTIAL = "id long, links long, rep long, other long"


def _task(threshold: float):
    def run(group: pa.Table) -> pa.Table:
        number, rep, weight = (group.column(c).to_numpy() for c in ("number", "rep", "w"))
        node = group.column("node").to_numpy()
        raw = np.stack([np.frombuffer(x.as_buffer(), dtype=np.float64) for x in group.column("raw")])
        raw = raw / np.abs(raw).max(axis=1, keepdims=True)
        count, label = linked(raw, weight, node == node.min(), threshold)
        some = np.flatnonzero(count)
        return pa.table({"id": pa.array(number[some], pa.int64()), "links": pa.array(count[some], pa.int64()), "rep": pa.array(rep[some], pa.int64()), "other": pa.array(rep[label[some]], pa.int64())})

    return run


def near_duplicates(embeddings: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(vec_id, n_links, component_id, kept) of every row of ``embeddings`` (vec_id, label, embedding)."""
    rows = written(embeddings.select(F.col("vec_id").cast("long").alias("vec_id"), F.col("label").cast("long").alias("label"), "embedding").mapInArrow(_vectors, "vec_id long, label long, raw binary"), "vectors")
    usable = rows.where("raw is not null and label is not null and vec_id is not null")
    reps = written(usable.groupBy("label", "raw").agg(F.min("vec_id").alias("rep"), F.count("*").alias("w")).withColumn("dim", (F.octet_length("raw") / 8).cast("int")).withColumn("number", F.monotonically_increasing_id()), "distinct")
    reps = reps.select("label", "rep", "w", "raw", "dim", "number")
    # pivots: a bounded sample of the largest labels, about one for each chunk; all vectors are dealt to them
    large = reps.groupBy("label", "dim").count().where(F.col("count") > CHUNK).orderBy(F.desc("count"), "label").limit(LARGE_LABELS)
    chosen = reps.join(F.broadcast(large), ["label", "dim"]).withColumn("h", F.xxhash64("rep"))
    chosen = chosen.withColumn("want", F.least(F.lit(PIVOTS), F.ceil(F.col("count") / CHUNK).cast("int")))
    near_enough = F.shiftrightunsigned("h", 11).cast("double") / 2.0**53 < F.lit(8.0) * F.col("want") / F.col("count")
    chosen = chosen.where(near_enough).groupBy("label", "dim", "want").agg(F.array_sort(F.collect_list(F.struct("h", "raw"))).alias("p")).select("label", "dim", F.expr("slice(p, 1, want)").alias("p"))
    pivots = {(r.label, r.dim): np.stack([_unit(bytes(x.raw)) for x in r.p]) for r in chosen.collect()}
    cells = written(reps.mapInArrow(_celled(pivots), "label long, rep long, w long, raw binary, dim int, number long, cell int, far double"), "cells")
    size = cells.groupBy("label", "dim", "cell").agg(F.ceil(F.count("*") / CHUNK).cast("int").alias("chunks"))
    placed = cells.join(size, ["label", "dim", "cell"]).withColumn("chunk", F.pmod(F.xxhash64("rep", F.lit(5)), F.col("chunks")).cast("int"))
    placed = placed.withColumn("node", F.col("cell").cast("long") * (1 << 32) + F.col("chunk"))
    nodes = placed.groupBy("label", "dim", "node", "cell").agg(F.max("far").alias("radius"))
    apart = [(k[0], k[1], i, j, float(np.linalg.norm(p[i] - p[j]))) for k, p in pivots.items() for i in range(len(p)) for j in range(len(p))]
    spark = embeddings.sparkSession
    apart = spark.createDataFrame(apart or [(0, 0, 0, 0, 0.0)], "label long, dim int, cell int, cell2 int, d double")
    other = nodes.select("label", "dim", F.col("node").alias("node2"), F.col("cell").alias("cell2"), F.col("radius").alias("radius2"))
    pairs = nodes.join(other, ["label", "dim"]).where("node <= node2").join(apart, ["label", "dim", "cell", "cell2"], "left")
    pairs = pairs.where(F.coalesce("d", F.lit(0.0)) <= F.col("radius") + F.col("radius2") + math.sqrt(2 - 2 * threshold) + SLACK)
    ends = pairs.select("label", "dim", "node", "node2", F.explode(F.array_distinct(F.array("node", "node2"))).alias("end"))
    tasks = placed.select("label", "dim", F.col("node").alias("end"), "number", "rep", "w", "raw").join(ends, ["label", "dim", "end"])
    tasks = tasks.select("label", "dim", F.col("node").alias("lo"), F.col("node2").alias("hi"), F.col("end").alias("node"), "number", "rep", "w", "raw")
    found = written(tasks.groupBy("label", "dim", "lo", "hi").applyInArrow(_task(threshold), PARTIAL), "found")
    links = found.groupBy("id").agg(F.sum("links").alias("links"))
    # ids of several vectors tie what these link to
    several = usable.groupBy("vec_id").agg(F.min(F.struct("label", "raw")).alias("x"), F.max(F.struct("label", "raw")).alias("y")).where("x <> y").select("vec_id")
    ties = usable.join(several, "vec_id").join(reps.select("label", "raw", "rep"), ["label", "raw"]).select("rep", F.col("vec_id").alias("other"))
    joined = components(found.select("rep", "other").union(ties).toDF("a", "b"))
    of = reps.join(links, reps.number == links.id, "left").join(joined.withColumnRenamed("id", "cid"), reps.rep == F.col("cid"), "left")
    of = of.select("label", "raw", (F.coalesce("links", F.lit(0)) + F.col("w") - 1).alias("n"), F.coalesce("component_id", "rep").alias("c"))
    out = rows.join(of, ["label", "raw"], "left")
    component = F.coalesce("c", "vec_id")
    forget(cells)
    return out.select("vec_id", F.coalesce("n", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"))


ORACLE = """
with recursive v as (select vec_id, label, [x::double for x in embedding] as e from embeddings where label is not null and vec_id is not null and embedding is not null and len(embedding) > 0),
u as (select * from v where not list_contains([x is null or not isfinite(x) for x in e], true) and list_sum([x * x for x in e]) > 0),
l as (select a.vec_id as a, b.vec_id as b from u a join u b on a.label = b.label and a.vec_id <> b.vec_id and len(a.e) = len(b.e) where list_cosine_similarity(a.e, b.e) >= 0.93),
r(a, b) as (select a, b from l union select r.a, l.b from r join l on r.b = l.a),
n as (select a, count(*) as k from l group by a), c as (select a, min(b) as b from r group by a)
select e.vec_id, coalesce(n.k, 0) as n_links, least(e.vec_id, coalesce(c.b, e.vec_id)) as component_id, e.vec_id = least(e.vec_id, coalesce(c.b, e.vec_id)) as kept
from embeddings e left join n on n.a = e.vec_id left join c on c.a = e.vec_id
"""
