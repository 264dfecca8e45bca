"""The comparison baselines: level-wise frequent item sets, and Spark's own FP-growth."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.operators.keysets import next_candidates, weigh
from latticework.plans.staging import held, staged


def frequent_itemsets(ctx: Context, minsupp: float | tuple[int, int], strategy: str = "auto") -> tuple[DataFrame, DataFrame]:
    """(mask, support_cnt) of all non-empty frequent sets, and the trace (k, candidates, frequent): every set is counted."""
    least = max(1, ctx.threshold(minsupp))
    candidates = ctx.attributes.select("mask")
    out, trace, k, n_candidates = None, [], 0, ctx.n
    while n_candidates:
        k += 1
        weighed = held(weigh(ctx, candidates, strategy=strategy), n_candidates)
        level = held(weighed.where(F.col("support_cnt") >= least).select("mask", "support_cnt"), n_candidates)
        n_level = level.count()
        trace.append((k, n_candidates, n_level))
        out = level if out is None else out.unionAll(level)
        candidates = held(next_candidates(level, ctx.n).select("mask"), n_level * n_level // 2)
        n_candidates = candidates.count()
    spark = ctx.spark
    return out if out is not None else spark.createDataFrame([], "mask long, support_cnt long"), spark.createDataFrame(trace, "k int, candidates long, frequent long")


def fpgrowth_itemsets(ctx: Context, minsupp: float) -> DataFrame:
    """(mask, support_cnt) by ``pyspark.ml.fpm.FPGrowth`` over the objects' item arrays."""
    from pyspark.ml.fpm import FPGrowth

    least = max(1, ctx.threshold(minsupp))
    rows = ctx.rows.select(bits.to_items(F.col("mask"), ctx.n).alias("items"))
    # A shade below the exact share, as FPGrowth multiplies floats; the count filter is exact.
    found = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(1, ctx.n_objects)), minConfidence=1.0).fit(rows).freqItemsets
    return found.where(F.col("freq") >= least).select(bits.from_items(F.col("items"), ctx.n).alias("mask"), F.col("freq").alias("support_cnt"))


def expand_itemsets(ctx: Context, concepts: DataFrame, minsupp: float | tuple[int, int]) -> DataFrame:
    """All frequent item sets back from the frequent concepts alone: every subset, with the largest support above it."""
    least = max(1, ctx.threshold(minsupp))
    level = staged(concepts.where((F.col("support_cnt") >= least) & (F.col("intent") != 0)).select(F.col("intent").alias("mask"), "support_cnt").groupBy("mask").agg(F.max("support_cnt").alias("support_cnt")))
    known = level
    while not level.isEmpty():
        below = level.select(F.explode(bits.lower_covers(F.col("mask"), ctx.n)).alias("mask"), "support_cnt").where("mask <> 0")
        merged = staged(known.unionAll(below).groupBy("mask").agg(F.max("support_cnt").alias("support_cnt")))
        level = staged(merged.join(known.select("mask", F.col("support_cnt").alias("old")), "mask", "left").where("old is null or old < support_cnt").select("mask", "support_cnt"))
        known = merged
    return known


def wide_itemsets(baskets: DataFrame, tid: str, item: str, least: int, most_size: int | None = None) -> DataFrame:
    """(items array, support_cnt) of all item sets over any number of items, with an absolute threshold.

    For contexts wider than a mask. Level by level: a set of the next size is a basket's
    frequent set with one of the basket's later items, and is counted only if all its subsets one
    smaller are frequent, so a long basket costs its frequent sets, not all its subsets.
    ``most_size`` stops earlier; by default the levels end where nothing is frequent.
    """
    own = baskets.select(F.col(tid).alias("t"), F.col(item).cast("long").alias("i")).where("i is not null").distinct()
    frequent = staged(own.groupBy("i").count().where(F.col("count") >= least))
    rows = staged(own.join(frequent.select("i"), "i", "left_semi"))
    level = frequent.select(F.array("i").alias("items"), F.col("count").alias("support_cnt"))
    out, sets, k = level, rows.select("t", F.array("i").alias("items")), 1
    while (most_size is None or k < most_size) and not level.isEmpty():
        k += 1
        if k == 2:
            longer = sets
        else:
            longer = sets.join(level.select("items"), "items", "left_semi")
        grown = longer.join(rows, "t").where(F.col("i") > F.element_at("items", -1)).select("t", F.concat("items", F.array("i")).alias("items"))
        if k > 2:
            # All subsets one smaller must be frequent: looked up once a different set, not once a basket.
            asked = grown.select("items").distinct()
            parts = asked.select("items", F.explode(F.transform(F.sequence(F.lit(1), F.lit(k)), lambda p: F.concat(F.slice("items", F.lit(1), p - 1), F.slice("items", p + 1, F.lit(k))))).alias("part"))
            whole = parts.join(level.select(F.col("items").alias("part")), "part").groupBy("items").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") == k).select("items")
            grown = grown.join(whole, "items", "left_semi")
        sets = staged(grown)
        level = staged(sets.groupBy("items").agg(F.count(F.lit(1)).alias("support_cnt")).where(F.col("support_cnt") >= least))
        out = out.unionAll(level)
    return out


def dense_itemsets(rows: DataFrame, items: str, total: int, least: int, weight: str | None = None, columns: DataFrame | None = None) -> DataFrame:
    """(items array, support_cnt) of all frequent sets of dense wide rows (an array column of longs, a row standing for ``weight`` equal ones).

    ``wide_itemsets`` costs every pair of items of a basket, which suits sparse ones. Here each
    level is one pass over the rows' bit columns (``operators.vertical``, made unless given); a level of
    more sets than the driver may hold leaves the whole task to FP-growth.
    """
    from latticework.operators import vertical

    own = vertical.bit_columns(rows, items, weight) if columns is None else columns
    found = vertical.frequent_sets(own, least)
    return _by_fpgrowth(rows, items, total, least, weight) if found is None else found


def _by_fpgrowth(rows: DataFrame, items: str, total: int, least: int, weight: str | None) -> DataFrame:
    from pyspark.ml.fpm import FPGrowth

    # FP-growth knows no weights and no null or repeated items: rows are repeated, and their items made sets.
    own = rows.select(F.array_compact(F.array_distinct(items)).alias("items"), *([weight] if weight else [])).where("items is not null")
    own = own.select("items", F.explode(F.array_repeat(F.lit(0), F.col(weight).cast("int")))).select("items") if weight else own
    found = FPGrowth(itemsCol="items", minSupport=max(0.0, (least - 0.5) / max(1, total)), minConfidence=1.0).fit(own).freqItemsets
    return found.where(F.col("freq") >= least).select(F.array_sort("items").alias("items"), F.col("freq").alias("support_cnt"))
