"""Connected components of a links table, without collecting it.

Edges point from larger to smaller ids.  A round joins what one task has of them
(edges dealt by their larger end) by union and find, so that each node of the task
hangs under the smallest one it is tied to there, and then lets every node skip
its parent for its parent's parent.  It ends when every node has one parent and
no parent has one: the number of rounds grows with the logarithm of the longest
chain.  Tasks hold a bounded number of edges at once.  Before edges are dealt,
each task joins its own, so a node with very many links sends one edge for each
task; children of one parent are never brought together, but in the step to the
grandparent, whose join can split them.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textblocks as tb
from .shared import forget, partitions, written

#: Edges that a task joins at once.
MOST_EDGES = 2_000_000
EDGES = "u long, v long, several long"


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Each node but the smallest of its component, and that smallest one."""
    ids, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    x, y = at[: len(u)], at[len(u) :]
    root = np.arange(len(ids))
    while True:
        low = np.minimum(root[x], root[y])
        new = root.copy()
        for k in (root[x], root[y], x, y):
            np.minimum.at(new, k, low)
        while (new[new] != new).any():
            new = new[new]
        if (new == root).all():
            break
        root = new
    below = np.flatnonzero(root != np.arange(len(ids)))
    return ids[below], ids[root[below]]


def _hung(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The forests of a task's edges, a bounded number at once.  ``several``, in the first row of each: where edges come in the order of u, how many go to another parent of a node."""
    u, v, last, held = [], [], None, 0

    def out() -> pa.RecordBatch:
        nonlocal last, held
        one, two = np.concatenate(u), np.concatenate(v)
        again = int(np.count_nonzero(one[1:] == one[:-1])) + int(last == one[0])
        last, held = one[-1], 0
        u.clear()
        v.clear()
        one, two = forest(one, two)
        several = np.zeros(len(one), dtype=np.int64)
        several[:1] = again
        return pa.record_batch([pa.array(one), pa.array(two), pa.array(several)], names=["u", "v", "several"])

    for batch in batches:
        if batch.num_rows:
            u.append(batch.column(0).to_numpy())
            v.append(batch.column(1).to_numpy())
            held += batch.num_rows
        if held >= MOST_EDGES:
            yield out()
    if held:
        yield out()


def components(links: DataFrame) -> DataFrame:
    """``links`` (a, b) in any order, repeats and loops allowed -> (id, component_id) for every linked node, the smallest id included.

    Null ends are no links.  An empty table gives an empty one.
    """
    n = partitions(links.sparkSession)
    edges, old = links.where("a is not null and b is not null and a <> b").select(F.greatest("a", "b").cast("long").alias("u"), F.least("a", "b").cast("long").alias("v")), None
    while True:
        dealt = edges.mapInArrow(tb.tidy(_hung), EDGES).select("u", "v").repartition(n, "u").sortWithinPartitions("u")
        hung = written(dealt.mapInArrow(tb.tidy(_hung), EDGES), "links")
        if old is not None:
            forget(old)
        parent = hung.groupBy("u").agg(F.min("v").alias("p")).withColumnRenamed("u", "child")
        up = hung.join(parent, hung.v == parent.child, "left").select("u", F.coalesce("p", "v").alias("v"), F.col("p").isNotNull().cast("long").alias("moved"), "several")
        new = written(up, "links")
        forget(hung)
        moved, several = new.agg(F.coalesce(F.sum("moved"), F.lit(0)), F.coalesce(F.sum("several"), F.lit(0))).first()
        edges, old = new.select("u", "v"), new
        if not moved and not several:
            break
    return edges.union(edges.select("v").distinct().select("v", F.col("v"))).toDF("id", "component_id")
