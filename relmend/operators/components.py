"""Connected components of an edge table by alternating star contraction."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from relmend.scratch import keep, release


#: An edge table up to this many rows (16 bytes each) is solved by union-find in one task, in one job; a larger one by rounds.
ONE_TASK = 500_000


def _union_find(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while up.setdefault(x, x) != x:
            up[x] = up[up[x]]
            x = up[x]
        return x

    for batch in batches:
        for a, b in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
            a, b = root(a), root(b)
            up[max(a, b)] = min(a, b)
    yield pa.RecordBatch.from_arrays([pa.array(list(up), pa.int64()), pa.array([root(x) for x in up], pa.int64())], ["node", "component"])


def _with_low(edges: DataFrame, low: DataFrame) -> DataFrame:
    """Give each edge its vertex's low mark. The key is rebuilt, so both sides are dealt anew and a hub can be split."""
    key = low.select(F.col("a").bitwiseXOR(F.lit(1)).alias("k"), "m")
    return edges.withColumn("k", F.col("a").bitwiseXOR(F.lit(1))).join(key, "k").drop("k")


def components(edges: DataFrame, src: str = "src", dst: str = "dst", max_rounds: int = 64, one_task: int = ONE_TASK) -> DataFrame:
    """Map every vertex of ``edges`` to the smallest vertex it can reach.

    Returns (node, component). Each round replaces a vertex's links by links to its smallest neighbour (large star, then
    small star), so every table stays linear in the number of edges and the number of rounds is logarithmic. Self links
    keep their vertex; null ends are dropped; an empty table gives an empty result.
    """
    pairs = edges.select(F.col(src).cast("long").alias("a"), F.col(dst).cast("long").alias("b")).where("a is not null and b is not null")
    pairs = keep(pairs.distinct(), "pairs")
    if pairs.count() <= one_task:
        found = keep(pairs.coalesce(1).mapInArrow(_union_find, "node long, component long"), "components")
        release(pairs)
        return found
    nodes = keep(pairs.select(F.explode(F.array("a", "b")).alias("node")).distinct(), "nodes")
    now = keep(pairs.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct(), "edges")
    before = None
    for _ in range(max_rounds):
        both = now.unionByName(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.col("a")).alias("m"))
        large = _with_low(both, low).where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()
        joined = _with_low(large, large.groupBy("a").agg(F.min("b").alias("m")))
        small = joined.select("a", F.col("m").alias("b")).unionByName(joined.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")))
        last, now = now, keep(small.where("a <> b").distinct(), "edges")
        release(last)
        state = now.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if state == before:
            break
        before = state
    root = now.groupBy(F.col("a").alias("node")).agg(F.min("b").alias("component"))
    found = keep(nodes.join(root, "node", "left").select("node", F.coalesce("component", "node").alias("component")), "components")
    release(pairs, nodes, now)
    return found
