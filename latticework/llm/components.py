"""Connected components by alternating star steps, as joins and minimum aggregates.

Each step rewires every edge towards the smallest vertex its end has seen; the edge
set ends as stars around each component's smallest vertex. Neighbour lists are never
gathered: a vertex's minimum is a partial aggregate, and an edge meets it in a join
that adaptive execution can split, so a hub's edges need not fit in one task. A counted,
small set of edges takes the same steps in one partition, without exchanges.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import staged

#: Edges up to which one partition holds them all (1.6 MB).
LONE = 100_000


def _large_star(edges: DataFrame, dealt: Callable[[DataFrame], DataFrame]) -> DataFrame:
    both = dealt(edges.select("a", "b").unionAll(edges.select(F.col("b").alias("a"), F.col("a").alias("b"))))
    least = both.groupBy("a").agg(F.min("b").alias("m")).select("a", F.least("a", "m").alias("m"))
    return both.where("b > a").join(least, "a").select(F.col("b").alias("a"), F.col("m").alias("b")).distinct()


def _small_star(edges: DataFrame, dealt: Callable[[DataFrame], DataFrame]) -> DataFrame:
    least = edges.groupBy("a").agg(F.min("b").alias("m"))
    moved = edges.join(least, "a").where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b"))
    return dealt(moved.unionAll(least.select("a", F.col("m").alias("b")))).distinct()


def _state(edges: DataFrame) -> tuple:
    return tuple(edges.agg(F.count(F.lit(1)), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)"))).first())


def components(edges: DataFrame, lone: int = LONE) -> DataFrame:
    """(vertex, component) of every vertex on an edge; ``edges``: longs (a, b) in any direction.

    The component is its smallest vertex. Self-loops and nulls are ignored. Each
    round is checkpointed; rounds grow with the logarithm of the component size.
    """
    edges = staged(edges.where("a <> b").select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).distinct())
    before = _state(edges)
    few = before[0] <= lone  # no step adds edges

    def dealt(df: DataFrame) -> DataFrame:
        return df.coalesce(1) if few else df

    edges = dealt(edges)
    while before[0]:
        edges = staged(_small_star(_large_star(edges, dealt), dealt))
        now = _state(edges)
        if now == before:
            break
        before = now
    return dealt(edges.select(F.col("a").alias("vertex"), F.col("b").alias("component")).unionAll(edges.select(F.col("b"), F.col("b")).distinct()))
