"""Connected components by alternating large and small stars over an edge table.

Edges are first contracted to a spanning forest inside each partition, then every round writes its edges
to the shared folder.  Minima are aggregated with a partial step and joined back from a written table, so a
centre that holds a third of all nodes is split like any other hot join key.  The driver sees two numbers a
round: the count and a checksum of the edges.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from gridrules.runtime import released, workers_import, written

FOREST_ROWS = 1_000_000


def forest(u: np.ndarray, v: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(node, root): each node that isn't the smallest of its component, with the smallest."""
    nodes, at = np.unique(np.concatenate([u, v]), return_inverse=True)
    a, b = at[: len(u)], at[len(u) :]
    label = np.arange(len(nodes))
    while True:
        low = np.minimum(label[a], label[b])
        new = label.copy()
        for x in (a, b, label[a], label[b]):
            np.minimum.at(new, x, low)
        new = new[new]
        if (new == label).all():
            break
        label = new
    other = np.flatnonzero(label != np.arange(len(nodes)))
    return nodes[other], nodes[label[other]]


def contracted(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
    u, v = np.zeros(0, np.int64), np.zeros(0, np.int64)
    for batch in batches:
        u, v = np.concatenate([u, batch["u"].to_numpy()]), np.concatenate([v, batch["v"].to_numpy()])
        if len(u) >= FOREST_ROWS:
            u, v = forest(u, v)
            if len(u) >= FOREST_ROWS // 2:
                yield pd.DataFrame({"u": u, "v": v})
                u, v = u[:0], v[:0]
    yield pd.DataFrame(dict(zip(("u", "v"), forest(u, v), strict=True)))


def components(edges: DataFrame) -> DataFrame:
    """(node, root) for every node of ``edges(u long, v long)``; root is the smallest node reachable.

    Self-loops and repeats are fine; null ends are dropped; no edges give no rows.
    """
    workers_import(edges.sparkSession)
    clean = edges.where(F.col("u").isNotNull() & F.col("v").isNotNull() & (F.col("u") != F.col("v"))).select("u", "v")
    now = written(clean.mapInPandas(contracted, "u long, v long").distinct(), "edges")
    before = None
    while True:
        mark = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        if not mark["n"] or mark == before:
            break
        before = mark
        for large in (True, False):
            both = now.unionByName(now.select(F.col("v").alias("u"), F.col("u").alias("v"))) if large else now
            low = written(both.groupBy("u").agg(F.min("v").alias("low")).select("u", F.least("u", "low").alias("low")), "lows")
            linked = both.join(low, "u")
            if large:
                pairs = linked.where(F.col("v") > F.col("u")).select(F.col("v").alias("u"), F.col("low").alias("v"))
            else:
                pairs = linked.select(F.explode(F.array(F.struct("u", "low"), F.struct(F.col("v").alias("u"), "low"))).alias("e")).select(F.col("e.u").alias("u"), F.col("e.low").alias("v"))
            after = written(pairs.where(F.col("u") != F.col("v")).distinct(), "edges")
            released(now, low)
            now = after
    roots = now.select(F.col("v").alias("u"), "v").distinct()
    return now.unionByName(roots).select(F.col("u").alias("node"), F.col("v").alias("root"))
