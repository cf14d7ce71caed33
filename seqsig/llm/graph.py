"""Connected components of an edge table by alternating stars; nothing is collected but two numbers a round.

Every task first replaces its edges by a spanning forest. Where the forests of all tasks are few edges by count, one task
joins them.
"""

from __future__ import annotations

import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from .common import materialise

EDGE = "a long, b long"
FEW = 300_000  # edges that one task may join: some 60 MB


def forest(pairs) -> list[tuple[int, int]]:
    """(root, member) for every node but the roots; the root is the least node."""
    up: dict[int, int] = {}

    def root(x: int) -> int:
        while (p := up.setdefault(x, x)) != x:
            up[x] = up[p]
            x = p
        return x

    for a, b in pairs:
        ra, rb = root(a), root(b)
        if ra != rb:
            up[max(ra, rb)] = min(ra, rb)
    return [(r, x) for x in list(up) if (r := root(x)) != x]


def _contract(batches):
    pairs: list[tuple[int, int]] = []
    limit = 200_000
    for batch in batches:
        pairs += zip(batch.column(0).to_pylist(), batch.column(1).to_pylist())
        if len(pairs) > limit:
            pairs = forest(pairs)
            limit = max(limit, 2 * len(pairs))
    got = forest(pairs)
    for i in range(0, len(got), 100_000):
        part = got[i : i + 100_000]
        yield pa.RecordBatch.from_arrays([pa.array([x[0] for x in part], pa.int64()), pa.array([x[1] for x in part], pa.int64())], names=["a", "b"])


def components(edges: DataFrame, a: str = "a", b: str = "b", rounds: int = 60, few: int = FEW) -> DataFrame:
    """(node, component): every node of edges with the least node that it reaches."""
    now = materialise(edges.select(F.least(a, b).alias("a"), F.greatest(a, b).alias("b")).where("a < b").mapInArrow(_contract, EDGE).distinct(), "edges")
    if now.count() <= few:
        return _named(materialise(now.coalesce(1).mapInArrow(_contract, EDGE), "edges"))
    seen = None
    for _ in range(rounds):
        both = now.union(now.select(F.col("b").alias("a"), F.col("a").alias("b")))
        least = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(least, "a").where("b > a").select(F.col("m").alias("a"), "b").where("a < b").distinct()
        low = large.groupBy("b").agg(F.min("a").alias("m"))
        small = large.join(low, "b").select(F.col("m").alias("a"), F.when(F.col("a") == F.col("m"), F.col("b")).otherwise(F.col("a")).alias("b")).where("a < b")
        now = materialise(small.mapInArrow(_contract, EDGE).distinct(), "edges")
        state = now.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")), F.lit(0)).alias("h")).first()
        if tuple(state) == seen:
            break
        seen = tuple(state)
    else:
        raise RuntimeError("components did not settle")
    return _named(now)


def _named(stars: DataFrame) -> DataFrame:
    return stars.select(F.col("b").alias("node"), F.col("a").alias("component")).union(stars.select("a", "a").distinct().toDF("node", "component"))
