"""Connected components by alternating star contraction on DataFrames.

Edge cases: links of a node to itself and repeated links count for nothing; nodes
without links are not named; null ends must not occur; no links give no rows.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import gathered, stored


def _large(edges: DataFrame) -> DataFrame:
    """Tie every larger neighbour of a node to the node's least neighbour."""
    both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
    least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
    return both.join(least, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small(edges: DataFrame) -> DataFrame:
    """Tie every smaller neighbour of a node, and the node, to the least of them."""
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return moved.unionByName(least.select("a", F.col("m").alias("b"))).distinct()


def _within(batches):
    """Links of one task's part replaced by a link from every node to the least one it reaches there."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        top = x
        while (up := parent.setdefault(top, top)) != top:
            top = up
        while parent[x] != top:
            parent[x], x = top, parent[x]
        return top

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
            x, y = root(a), root(b)
            parent[max(x, y)] = min(x, y)
    rows = [(x, root(x)) for x in parent]
    rows = [r for r in rows if r[0] != r[1]]
    for i in range(0, len(rows), 1 << 16):
        yield pa.RecordBatch.from_arrays([pa.array([r[k] for r in rows[i : i + (1 << 16)]], pa.int64()) for k in (0, 1)], names=["a", "b"])


def connected(links: DataFrame, rounds: int = 60, nodes: int | None = None) -> DataFrame:
    """(node, root): the least node reachable from each node that has a link.

    ``links`` has two long columns ``a`` and ``b``.  Each round writes its edges
    to the shared folder, so lineage stays short and a lost executor costs one
    round.  Only a count and a checksum reach the driver.  Neighbour lists are
    never gathered: a hub is reduced by partial minima.  With ``nodes``, about how many
    there are, edges are written in no more files than they need.
    """
    # every part is contracted by itself first, which shortens long chains before the rounds
    apart = links.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct()
    few = gathered if nodes is not None else lambda df, rows: df
    edges = stored(few(apart.mapInArrow(_within, "a long, b long"), nodes))
    mark = None
    for _ in range(rounds):
        now = edges.agg(F.count("*"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0).cast("decimal(38,0)"))).first()
        now = (now[0], now[1])
        if now == mark or not now[0]:
            break
        mark = now
        edges = stored(few(_small(_large(edges)), now[0]))
    else:
        raise RuntimeError(f"components have not settled in {rounds} rounds")
    return edges.select(F.col("a").alias("node"), F.col("b").alias("root")).unionByName(
        edges.select(F.col("b").alias("node"), F.col("b").alias("root")).distinct()
    )
