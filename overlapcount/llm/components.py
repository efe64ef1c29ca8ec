"""Connected components of an edge table, by alternating large-star and small-star steps."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.folders import discard
from ..sources.packages import ship
from .batches import checkpointed

#: Edges that one task joins in memory, at 16 bytes each and a few times that for its arrays; more go through rounds of the cluster.
LOCAL_EDGES = 1 << 20


def roots_of(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The nodes of some edges, and the smallest node that each reaches."""
    nodes, ends = np.unique(np.concatenate([a, b]), return_inverse=True)
    u, v = ends[: len(a)], ends[len(a) :]
    root = np.arange(len(nodes))
    while True:
        low = np.minimum(root[u], root[v])
        before = root.copy()
        # the larger root of an edge's ends is hung below the smaller one, then all paths are cut short
        np.minimum.at(root, before[u], low)
        np.minimum.at(root, before[v], low)
        while not np.array_equal(root, root[root]):
            root = root[root]
        if np.array_equal(root, before):
            return nodes, nodes[root]


def components(edges: DataFrame, a: str = "a", b: str = "b", local: int = LOCAL_EDGES) -> DataFrame:
    """(node, root) for each node of an edge: the smallest node reachable. Loops and null ends are dropped.

    Up to ``local`` edges are joined by one task. More take rounds, each of which rewires edges to the
    smallest neighbour; a node's neighbours are only ever reduced to their minimum (summed before the
    shuffle), never gathered. The rounds grow with the logarithm of the nodes.
    """
    pairs = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).filter("u <> v")
    down, before = checkpointed(pairs.select(F.greatest("u", "v").alias("u"), F.least("u", "v").alias("v")).distinct()), None
    if down.count() <= local:
        ship(edges.sparkSession)

        def join(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            held = [[x.column(c).to_numpy() for c in ("u", "v")] for x in batches if x.num_rows]
            if held:
                found = roots_of(*(np.concatenate(x) for x in zip(*held, strict=True)))
                yield pa.RecordBatch.from_arrays([pa.array(x) for x in found], ["node", "root"])

        kind = down.schema["u"].dataType.simpleString()
        return down.coalesce(1).mapInArrow(join, f"node {kind}, root {kind}")
    while True:
        both = down.unionByName(down.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).select("u", F.least("u", "m").alias("m"))
        large = checkpointed(both.join(least, "u").filter("v > u").select(F.col("v").alias("u"), F.col("m").alias("v")).filter("u <> v").distinct())
        least = large.groupBy("u").agg(F.min("v").alias("m"))
        linked = large.join(least, "u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        next_ = checkpointed(linked.unionByName(least.select("u", F.col("m").alias("v"))).filter("u <> v").distinct())
        discard(down, large)
        down = next_
        state = tuple(down.agg(F.count("*"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)"))).first())
        if state == before:
            break
        before = state
    stars = down.select(F.col("u").alias("node"), F.col("v").alias("root"))
    return stars.unionByName(stars.select(F.col("root").alias("node"), "root").distinct())
