"""Cost and accuracy measures, sketches and comparisons."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.concepts import intersection_fixpoint, subset_sweep
from latticework.operators.context import Context
from latticework.operators.itemsets import fpgrowth_itemsets, frequent_itemsets
from latticework.operators.keysets import iceberg, mine_keys
from latticework.operators.lattice import cover_edges
from latticework.operators.lectic import lectic_enumerate
from latticework.operators.rules import all_rules, neighbour_basis, stem_basis
from latticework.plans.staging import staged


def context_profile(ctx: Context) -> DataFrame:
    """(objects, items, patterns, average_row)."""
    return ctx.patterns.agg(F.coalesce(F.sum("weight"), F.lit(0)).cast("long").alias("objects"), F.lit(ctx.n).cast("long").alias("items"), F.count(F.lit(1)).alias("patterns"), (F.sum(bits.size(F.col("mask")) * F.col("weight")) / F.sum("weight")).alias("average_row"))


def closed_vs_itemsets(ctx: Context, minsupps: list, with_longest: bool = False) -> DataFrame:
    """(minsupp_pct, closed, itemsets, ratio[, longest]) at each threshold; item sets exclude the empty set."""
    rows = []
    for s in minsupps:
        closed = lectic_enumerate(ctx, s).count()
        sets, longest = frequent_itemsets(ctx, s)[0].agg(F.count(F.lit(1)), F.coalesce(F.max(bits.size(F.col("mask"))), F.lit(0))).first()
        rows.append((float(s) * 100, closed, sets, sets / closed if closed else 0.0, longest))
    out = ctx.spark.createDataFrame(rows, "minsupp_pct double, closed long, itemsets long, ratio double, longest int")
    return out if with_longest else out.drop("longest")


def basis_report(ctx: Context, minsupp, minconfs: list) -> DataFrame:
    """(minsupp_pct, exact_rules, stem_basis, minconf_pct, approximate_rules, neighbour_basis) for each minconf."""
    sets = staged(frequent_itemsets(ctx, minsupp)[0])
    concepts = staged(iceberg(ctx, minsupp, "lectic"))
    edges = staged(cover_edges(ctx, concepts))
    stem = stem_basis(ctx, minsupp).count()
    rows = []
    for c in minconfs:
        found = all_rules(ctx, sets, c).agg(F.count_if(F.col("support_cnt") == F.col("premise_cnt")), F.count_if(F.col("support_cnt") < F.col("premise_cnt"))).first()
        rows.append((float(minsupp) * 100, found[0], stem, float(c) * 100, found[1], neighbour_basis(ctx, edges, minsupp, c).count()))
    return ctx.spark.createDataFrame(rows, "minsupp_pct double, exact_rules long, stem_basis long, minconf_pct double, approximate_rules long, neighbour_basis long")


def compare_methods(ctx: Context, minsupp: float = 0) -> DataFrame:
    """(method, seconds, passes, results, state_rows): the methods side by side on one context."""
    ctx.n_objects  # noqa: B018  patterns are staged before any clock starts
    rows = []

    def timed(name: str, run) -> None:
        start = time.time()
        results, passes, state = run()
        rows.append((name, round(time.time() - start, 3), passes, results, state))

    def keysets():
        found = mine_keys(ctx, minsupp)
        return found.intents.count(), found.trace.where("weighed > 0").count(), found.keys.count()

    def itemsets():
        sets, trace = frequent_itemsets(ctx, minsupp)
        return sets.count(), trace.count(), sets.count()

    patterns = ctx.patterns.count()
    timed("key-set miner", keysets)
    timed("lectic enumerator", lambda: (lectic_enumerate(ctx, minsupp).count(), 1, patterns + 1))
    timed("intersection fixpoint", lambda: ((n := intersection_fixpoint(ctx).count()), 1, n))
    if minsupp > 0:
        timed("item-set miner", itemsets)
        timed("fp-growth", lambda: ((n := fpgrowth_itemsets(ctx, minsupp).count()), 2, n))
    if ctx.n <= 12:
        timed("subset sweep", lambda: (subset_sweep(ctx).count(), 1, 1 << ctx.n))
    return ctx.spark.createDataFrame(rows, "method string, seconds double, passes long, results long, state_rows long")


def cube_supports(df: DataFrame, cols: list[str]) -> DataFrame:
    """Counts of all value combinations of nominal columns, by one cube: a cross-check of supports."""
    return df.cube(*cols).agg(F.count(F.lit(1)).alias("support_cnt"), F.grouping_id().alias("gid"))


def rank_concepts(concepts: DataFrame) -> DataFrame:
    """(intent, support_cnt, k, nth, rnk, dense, tile, pct) within intents of equal size, largest support first."""
    w = Window.partitionBy("k").orderBy(F.desc("support_cnt"), "intent")
    by = Window.partitionBy("k").orderBy(F.desc("support_cnt"))
    own = concepts.withColumn("k", bits.size(F.col("intent")).cast("long"))
    places = [F.row_number().over(w).cast("long").alias("nth"), F.rank().over(by).cast("long").alias("rnk"), F.dense_rank().over(by).cast("long").alias("dense")]
    return own.select("intent", "support_cnt", "k", *places, F.ntile(4).over(w).cast("long").alias("tile"), F.round(F.percent_rank().over(by), 9).alias("pct"))


def top_concepts(concepts: DataFrame, k: int) -> DataFrame:
    return concepts.orderBy(F.desc("support_cnt"), "intent").limit(k)


def estimate_patterns(ctx: Context) -> DataFrame:
    """(patterns_estimate, objects): an approximate distinct count of row patterns, without their exchange."""
    return ctx.rows.agg(F.approx_count_distinct("mask", 0.02).alias("patterns_estimate"), F.count(F.lit(1)).alias("objects"))


def sketch_patterns(ctx: Context) -> DataFrame:
    """(patterns_estimate, median_size, commonest): distinct row patterns, median row size and commonest patterns by mergeable sketches."""
    size = bits.size(F.col("mask"))
    return ctx.rows.agg(F.hll_sketch_estimate(F.hll_sketch_agg("mask", F.lit(14))).alias("patterns_estimate"), F.percentile_approx(size, 0.5, 10_000).alias("median_size"), F.transform(F.expr("approx_top_k(mask, 5)"), lambda x: x["item"]).alias("commonest"))


def meets_of(ctx: Context) -> DataFrame:
    """(method, meets): how many intersections of sets each method forms on one context, the worst-case cost's measure.

    ``subset sweep``: every subset with every row; ``lectic enumerator``: every tried set with every
    row; ``intersection method``: every concept found with every column.
    """
    patterns, n = ctx.n_patterns, ctx.n
    concepts = intersection_fixpoint(ctx).count()
    rows = [("intersection method", concepts * n), ("lectic enumerator", concepts * n * patterns), ("subset sweep", (1 << n) * patterns)]
    return ctx.spark.createDataFrame(rows, "method string, meets long")


def sample_minsupp(ctx: Context, fraction: float, seed: int, most_concepts: int) -> float:
    """A threshold at which a sample has at most ``most_concepts`` frequent patterns; a starting point, never a result."""
    sample = ctx.rows.sample(fraction, seed).groupBy("mask").count().orderBy(F.desc("count")).limit(most_concepts + 1).agg(F.min("count"), F.sum("count")).first()
    return 0.0 if not sample[1] else sample[0] / sample[1]
