"""All concepts of a context: subset sweep, intersection fixpoint (both sides), incremental updates."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.operators.derive import all_sets, close_many
from latticework.plans.staging import BROADCAST_ROWS, broadcast_if_small, held, staged


def with_support(ctx: Context, intents: DataFrame) -> DataFrame:
    """(intent, support_cnt) of a frame of intents."""
    return close_many(ctx, intents.select(F.col("intent").alias("mask"))).select(F.col("closure").alias("intent"), "support_cnt")


def subset_sweep(ctx: Context, side: str = "attributes", most: int = 20) -> DataFrame:
    """Every subset's concept, duplicates removed: 2 to the n closures, guarded."""
    if side == "attributes":
        return close_many(ctx, all_sets(ctx, most)).select(F.col("closure").alias("intent"), "support_cnt").distinct()
    masks = [r[0] for r in ctx.patterns.select("mask").orderBy("mask").limit(most + 1).collect()]
    if len(masks) > most:
        raise ValueError(f"more than {most} row patterns")
    meet = F.lit(ctx.full).cast("long")
    for i, m in enumerate(masks):
        meet = meet.bitwiseAND(F.when(F.getbit("id", F.lit(i)) == 1, F.lit(m)).otherwise(F.lit(ctx.full)))
    return with_support(ctx, ctx.spark.range(1 << len(masks)).select(meet.alias("intent")).distinct())


def intersection_fixpoint(ctx: Context, side: str = "objects", most: int | None = None) -> DataFrame:
    """(intent, support_cnt): close the row patterns, or the column extents, under intersection.

    Semi-naive: only what the last round found meets the generators again. On the
    column side an extent stands for its closed intent, so a meet of extents is the
    closure of a union of intents. ``most`` stops a lattice that grows too large.
    """
    if side == "objects" and ctx.n_patterns > BROADCAST_ROWS:
        side = "attributes"  # the same concepts; what meets the patterns is then an equi-join, never a product
    if side == "objects":
        generators = broadcast_if_small(staged(ctx.patterns.select(F.col("mask").alias("g"))))
        start = ctx.patterns.select(F.col("mask").alias("intent")).unionAll(ctx.spark.range(1).select(F.lit(ctx.full).alias("intent"))).distinct()

        def step(fresh: DataFrame) -> DataFrame:
            return fresh.join(generators).select(F.col("intent").bitwiseAND(F.col("g")).alias("intent")).distinct()
    else:
        columns = staged(close_many(ctx, ctx.attributes).select(F.col("closure").alias("g")).distinct())
        generators = F.broadcast(columns)  # at most n rows
        start = close_many(ctx, ctx.spark.range(1).select(F.lit(0).cast("long").alias("mask"))).select(F.col("closure").alias("intent"))

        def step(fresh: DataFrame) -> DataFrame:
            unions = fresh.join(generators, ~bits.contains(F.col("intent"), F.col("g"))).select(F.col("intent").bitwiseOR(F.col("g")).alias("mask")).distinct()
            return close_many(ctx, unions).select(F.col("closure").alias("intent")).distinct()

    width = ctx.patterns.count() if side == "objects" else ctx.n
    known = fresh = held(start, width + 1)
    n_fresh = n_known = fresh.count()
    while n_fresh:
        fresh = held(step(fresh).join(known, "intent", "left_anti"), n_fresh * width)
        n_fresh = fresh.count()
        known, n_known = known.unionAll(fresh), n_known + n_fresh  # parts are written once
        if most is not None and n_known > most:
            raise ValueError(f"more than {most} concepts; raise minsupp or restrict the view")
    return with_support(ctx, known)


def intersection_trace(ctx: Context) -> DataFrame:
    """(step, attr, intent, fresh): the order in which columns and their meets with earlier ones appear by hand."""
    from latticework.operators.lectic import kernel

    columns = {r["attr"]: r["closure"] for r in close_many(ctx, ctx.attributes).join(ctx.attributes, "mask").select("attr", "closure").collect()}
    own = kernel(ctx)  # of checked size

    def closed(mask: int) -> int:
        return own.close(mask)[0]

    known, rows = [closed(0)], [(0, 0, closed(0), True)]
    for attr in sorted(columns):
        for k in [columns[attr], *(closed(x | columns[attr]) for x in list(known))]:
            if k not in known:
                known.append(k)
                rows.append((len(rows), attr, k, True))
    return ctx.spark.createDataFrame(rows, "step int, attr int, intent long, fresh boolean")


def insert_objects(concepts: DataFrame, fresh: DataFrame, full: int) -> DataFrame:
    """Concepts after new row patterns (mask, weight): old intents, their meets with new rows, and exact supports.

    Repeated meets within the batch are closed first, so a batch costs its own size
    times the concepts, whatever the table behind them.
    """
    batch = fresh.groupBy("mask").agg(F.sum("weight").alias("weight"))
    own = Context(batch.select(F.lit(0).cast("long").alias("obj"), "mask"), [str(i) for i in range(full.bit_length())])
    own.__dict__["patterns"] = staged(batch)
    meets = intersection_fixpoint(own).select(F.col("intent").alias("g"))
    old = staged(concepts)
    candidates = old.join(broadcast_if_small(staged(meets))).select(F.col("intent").bitwiseAND(F.col("g")).alias("intent"), "support_cnt")
    # A set's old support is that of the largest old extent whose intent contains it.
    before = candidates.unionAll(old.select("intent", "support_cnt")).groupBy("intent").agg(F.max("support_cnt").alias("before"))
    added = close_many(own, before.select(F.col("intent").alias("mask"))).select(F.col("mask").alias("intent"), F.col("support_cnt").alias("added"))
    return before.join(added, "intent").select("intent", (F.col("before") + F.col("added")).alias("support_cnt"))


def insert_attributes(ctx: Context, wider: Context) -> DataFrame:
    """Concepts after columns were appended: old intents closed in ``wider``, then with each new column in turn."""
    shift = wider.n - ctx.n
    old = intersection_fixpoint(ctx).select(F.shiftleft("intent", shift).alias("mask"))
    known = staged(close_many(wider, old).select(F.col("closure").alias("intent"), "support_cnt").distinct())
    for i in range(ctx.n + 1, wider.n + 1):  # one column at a time: what the concepts and it share
        more = known.select(F.col("intent").bitwiseOR(F.lit(bits.bit(i, wider.n)).cast("long")).alias("mask"))
        known = staged(known.unionAll(close_many(wider, more).select(F.col("closure").alias("intent"), "support_cnt")).distinct())
    return known
