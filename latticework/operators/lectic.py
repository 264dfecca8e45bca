"""Lectic enumeration: each next intent from the previous one, in independent ranges.

The theorem behind it needs no closed start, so the masks are cut into ranges, each
walked by one task from the set before it. A task holds the clarified patterns (a
broadcast of checked size) and one set; more patterns than that take rounds over frames.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.operators.derive import close_many
from latticework.plans.staging import staged

#: Patterns a task may hold (16 bytes each).
MOST_PATTERNS = 4_000_000


class Kernel:
    """Closures over clarified patterns; with a threshold, infrequent sets close to everything."""

    def __init__(self, masks: np.ndarray, weights: np.ndarray, n: int, least: int = 0):
        self.masks, self.weights, self.n, self.least, self.full = masks, weights, n, least, (1 << n) - 1

    def close(self, mask: int) -> tuple[int, int]:
        own = (self.masks & mask) == mask
        count = int(self.weights[own].sum())
        if count < self.least:
            return self.full, count
        return (int(np.bitwise_and.reduce(self.masks[own])) if own.any() else self.full), count

    def next(self, a: int) -> tuple[int, int] | None:
        """The smallest closed set beyond ``a`` and its support; none after the full set."""
        for p in range(self.n):  # from the last attribute to the first
            b = 1 << p
            if a & b:
                continue
            closed, count = self.close((a >> p + 1 << p + 1) | b)
            if closed >> p + 1 == a >> p + 1:
                return closed, count
        return None

    def walk(self, low: int, high: int) -> Iterator[tuple[int, int]]:
        """Closed sets in [low, high), ascending."""
        at = self.close(0) if low == 0 else self.next(low - 1)
        while at is not None and at[0] < high:
            yield at
            at = self.next(at[0])


def kernel(ctx: Context, least: int = 0) -> Kernel:
    rows = ctx.patterns.limit(MOST_PATTERNS + 1).toArrow()
    if rows.num_rows > MOST_PATTERNS:
        raise ValueError("too many patterns for one task; use lectic_frontier")
    return Kernel(rows["mask"].to_numpy(), rows["weight"].to_numpy(), ctx.n, least)


def next_intent(ctx: Context, mask: int) -> int | None:
    found = kernel(ctx).next(mask)
    return None if found is None else found[0]


def _ranges(own: Kernel, splits: int, most: int = 512) -> list[tuple[int, int]]:
    """At least ``splits`` non-empty ranges of masks (fewer if there are no more), found by probing for first intents.

    Widths differ: crowded ends of the order are cut finer, as only ranges that hold an
    intent are cut on.
    """
    ranges, probes = [(0, 1 << own.n)], 0
    while len(ranges) < splits and probes < most:
        cut = []
        for low, high in ranges:
            half = (low + high) // 2
            for a, b in ((low, half), (half, high)) if high - low > 1 else ((low, high),):
                at = own.close(0) if a == 0 else own.next(a - 1)
                probes += 1
                if at is not None and at[0] < b:
                    cut.append((a, b))
        if cut == ranges:
            break
        ranges = cut
    return ranges


def lectic_enumerate(ctx: Context, minsupp: float | tuple[int, int] = 0, splits: int = 64, symmetries: list[list[int]] | None = None) -> DataFrame:
    """(intent, support_cnt): all frequent concepts, range by range without a shuffle of results.

    ``symmetries``: permutations of the attributes (lists of 1-based images) that leave the
    context unchanged; only the smallest image of each orbit is returned, and ranges whose
    leading attributes a permutation maps to a smaller prefix are not walked at all.
    Patterns beyond ``MOST_PATTERNS`` take ``lectic_frontier``.
    """
    if ctx.n_patterns > MOST_PATTERNS:
        found = lectic_frontier(ctx, minsupp)
        if not symmetries:
            return found
        images = [sum((F.when(F.col("intent").bitwiseAND(F.lit(bits.bit(i, ctx.n))) != 0, F.lit(bits.bit(p[i - 1], ctx.n))).otherwise(0) for i in range(1, ctx.n + 1)), F.lit(0)) for p in symmetries]
        return found.where(F.col("intent") <= F.least(F.col("intent"), *images))
    own = kernel(ctx, ctx.threshold(minsupp))
    n, least = ctx.n, own.least

    def image(mask: int, perm: list[int]) -> int:
        return sum(1 << (n - perm[i - 1]) for i in range(1, n + 1) if mask >> (n - i) & 1)

    def smallest(low: int, high: int) -> bool:
        """May the range hold a smallest image? Not if a permutation moves its fixed leading attributes to a smaller prefix."""
        free = (high - low).bit_length() - 1
        for p in symmetries or []:
            lead = p[: n - free]
            if lead and set(lead) == set(range(1, n - free + 1)) and image(low, p) >> free < low >> free:
                return False
        return True

    ranges = [r for r in _ranges(own, splits) if smallest(*r)]
    shared = ctx.spark.sparkContext.broadcast((own, ranges))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own, ranges = shared.value
        for batch in batches:
            for part in batch.column(0).to_pylist():
                found = own.walk(*ranges[part])
                rows = [(m, c) for m, c in found if c >= least and (not symmetries or m <= min(image(m, p) for p in symmetries))]
                for s in range(0, max(1, len(rows)), 10_000):
                    own_rows = rows[s : s + 10_000]
                    yield pa.RecordBatch.from_arrays([pa.array([m for m, _ in own_rows], pa.int64()), pa.array([c for _, c in own_rows], pa.int64())], names=["intent", "support_cnt"])

    # Neighbouring ranges cost alike; dealing them round-robin evens the tasks.
    return ctx.spark.range(len(ranges)).repartition(max(1, min(len(ranges), 64))).mapInArrow(run, "intent long, support_cnt long")


def lectic_frontier(ctx: Context, minsupp: float | tuple[int, int] = 0) -> DataFrame:
    """The same by rounds over frames, for patterns too many for a task: canonical children of the last round's intents."""
    n, least = ctx.n, ctx.threshold(minsupp)
    fresh = staged(close_many(ctx, ctx.spark.range(1).select(F.lit(0).cast("long").alias("mask"))).select(F.col("closure").alias("intent"), "support_cnt", F.lit(n).alias("p")).where(F.col("support_cnt") >= least))
    known = fresh
    while not fresh.isEmpty():
        # A child adds attribute bit b below the bit its parent was made with, and agrees with it above b.
        children = fresh.select("intent", "p", F.explode(bits.absent_bits(F.col("intent"), n)).alias("b")).where("b < shiftleft(1L, p)")
        sets = children.select("intent", "b", F.col("intent").bitwiseOR(F.col("b")).alias("mask"))
        closed = close_many(ctx, sets).where(F.col("support_cnt") >= least)
        position = F.log2(F.col("b").cast("double")).cast("int")
        met = sets.join(closed, "mask").withColumn("p", position)
        canonical = F.expr("shiftright(closure, p + 1) = shiftright(intent, p + 1)")
        fresh = staged(met.where(canonical).select(F.col("closure").alias("intent"), "support_cnt", "p"))
        known = known.unionAll(fresh)
    return known.select("intent", "support_cnt")


def lectic_trace(ctx: Context) -> DataFrame:
    """(step, a, attr, tried, closure, accepted): every test in order."""
    own, rows = kernel(ctx), []
    a = own.close(0)[0]
    while a != ctx.full:
        for p in range(ctx.n):
            if a >> p & 1:
                continue
            tried = (a >> p + 1 << p + 1) | (1 << p)
            closed = own.close(tried)[0]
            good = closed >> p + 1 == a >> p + 1
            rows.append((len(rows) + 1, a, ctx.n - p, tried, closed, good))
            if good:
                a = closed
                break
    return ctx.spark.createDataFrame(rows, "step int, a long, attr int, tried long, closure long, accepted boolean")


def with_previous(ctx: Context, concepts: DataFrame, splits: int = 16) -> DataFrame:
    """(intent, support_cnt, previous): the lectic predecessor; null for the first intent alone.

    Ranges of the order are sorted each by itself; the last intent of each (one row a range)
    is carried over to the next.
    """
    from pyspark.sql import Window

    width = max(1, -(-(1 << ctx.n) // splits))
    own = concepts.withColumn("part", F.expr(f"intent div {width}L"))
    last = own.groupBy("part").agg(F.max("intent").alias("last")).select("part", F.lag("last").over(Window.orderBy("part")).alias("carried"))  # at most ``splits`` rows
    inside = F.lag("intent").over(Window.partitionBy("part").orderBy("intent"))
    return own.withColumn("inside", inside).join(F.broadcast(last), "part").select("intent", "support_cnt", F.coalesce("inside", "carried").alias("previous"))
