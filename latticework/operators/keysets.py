"""Key sets (minimal generators) and intents level by level, from supports alone.

A set is a key if its support differs from that of every subset one smaller. Keys
form an order ideal, so candidates of the next size come from a prefix join of the last
keys whose subsets are all keys; one pass weighs them. The closure of a key is the
key with every attribute that leaves its support unchanged, where a union that was not
weighed takes the least support of the keys in it.

With a threshold, infrequent candidates are pruned but kept in a border: a union that holds
a border set has another support than any frequent set.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.plans.planner import containment_join
from latticework.plans.staging import counted, held, staged


@dataclass
class Mined:
    keys: DataFrame  # mask, k, support_cnt, closure
    intents: DataFrame  # intent, support_cnt
    border: DataFrame  # mask, k, support_cnt
    trace: DataFrame  # k, candidates, keys, weighed, inferred


def weigh(ctx: Context, candidates: DataFrame, weight: DataFrame | None = None, strategy: str = "auto", n_candidates: int | None = None) -> DataFrame:
    """The candidates with ``support_cnt``, counted in one pass over the patterns."""
    own = weight if weight is not None else ctx.patterns
    met = containment_join(own, candidates.select("mask"), ctx.n, strategy, ctx.n_patterns, n_candidates).groupBy("mask").agg(F.sum("weight").alias("support_cnt"))
    return candidates.join(met, "mask", "left").withColumn("support_cnt", F.coalesce("support_cnt", F.lit(0).cast("long")))


def next_candidates(keys: DataFrame, n: int) -> DataFrame:
    """(mask, least): sets one larger all of whose subsets one smaller are keys, with the least support of these."""
    low = F.col("mask").bitwiseAND(-F.col("mask"))
    own = keys.select("mask", low.alias("last"), F.col("mask").bitwiseXOR(low).alias("prefix"))
    pairs = own.alias("x").join(own.alias("y"), (F.col("x.prefix") == F.col("y.prefix")) & (F.col("x.last") > F.col("y.last")))
    joined = pairs.select(F.col("x.mask").bitwiseOR(F.col("y.last")).alias("mask"))
    subsets = joined.select("mask", bits.size(F.col("mask")).alias("k"), F.explode(bits.lower_covers(F.col("mask"), n)).alias("sub"))
    met = subsets.join(keys.select(F.col("mask").alias("sub"), "support_cnt"), "sub")
    return met.groupBy("mask", "k").agg(F.count(F.lit(1)).alias("held"), F.min("support_cnt").alias("least")).where("held = k").select("mask", "least")


def infer_support(keys: DataFrame, sets: DataFrame, largest_only: bool = False) -> DataFrame:
    """(mask, support_cnt) of any sets: the least support of the keys they contain (or of those within no other such key)."""
    asked = sets.select("mask").distinct().withColumn("weight", F.lit(0))
    own = keys.select("mask", F.col("support_cnt").alias("s"))
    pairs = containment_join(asked, own, bits.MOST_ATTRIBUTES).select(F.col("row").alias("mask"), F.col("mask").alias("key"), "s")
    if largest_only:  # a key within another key of the same set adds nothing
        pairs = staged(pairs)
        inner = pairs.alias("x").join(pairs.alias("y"), (F.col("x.mask") == F.col("y.mask")) & (F.col("x.key") != F.col("y.key")) & bits.contains(F.col("y.key"), F.col("x.key")))
        pairs = pairs.join(inner.select(F.col("x.mask").alias("mask"), F.col("x.key").alias("key")).distinct(), ["mask", "key"], "left_anti")
    return pairs.groupBy("mask").agg(F.min("s").alias("support_cnt"))


def close_keys(keys: DataFrame, weighed: DataFrame, border: DataFrame | None, n: int, n_keys: int) -> tuple[DataFrame, DataFrame]:
    """(mask, k, support_cnt, closure) of all keys from supports alone; and (k, inferred), the supports inferred for each size.

    A key's closure adds every attribute that leaves its support unchanged. A union
    with one more attribute was weighed, or holds a border set (then its support
    differs), or takes the least support of the keys in it.
    """
    unions = held(keys.select("mask", "k", "support_cnt", F.explode(bits.absent_bits(F.col("mask"), n)).alias("b")).withColumn("u", F.col("mask").bitwiseOR(F.col("b"))), n_keys * n)
    ask = unions.join(weighed.select(F.col("mask").alias("u"), F.col("support_cnt").alias("counted")), "u", "left")
    rest = held(ask.where("counted is null").groupBy(F.col("u").alias("mask")).agg(F.max("k").alias("k")), n_keys * n)
    guess = infer_support(keys, rest)
    if border is not None:
        cut = containment_join(rest.select("mask", F.lit(0).alias("weight")), border.select("mask"), bits.MOST_ATTRIBUTES).select(F.col("row").alias("mask")).distinct()
        guess = guess.join(cut, "mask", "left_anti")
    same = ask.join(guess.select(F.col("mask").alias("u"), F.col("support_cnt").alias("guess")), "u", "left").where(F.coalesce("counted", "guess") == F.col("support_cnt"))
    added = same.groupBy("mask").agg(F.bit_or("b").alias("added"))
    closed = keys.join(added, "mask", "left").select("mask", "k", "support_cnt", F.col("mask").bitwiseOR(F.coalesce("added", F.lit(0).cast("long"))).alias("closure"))
    return held(closed, n_keys), rest.groupBy("k").agg(F.count(F.lit(1)).alias("inferred"))


def mine_keys(ctx: Context, minsupp: float | tuple[int, int] = 0, weight: str | Column = "count", strategy: str = "auto") -> Mined:
    """Keys, intents, border and trace. ``weight``: ``count``, or a strictly positive measure (column of the rows, summed).

    A level is one weighing and one candidate step, each staged once, so a lost executor
    costs one level at most. Closures need supports only, so all levels share one step
    after the last weighing. The trace tells a level's inferred supports at the level of
    the unions' size.
    """
    spark, n = ctx.spark, ctx.n
    measured = None
    if not (isinstance(weight, str) and weight == "count"):
        own = F.col(weight) if isinstance(weight, str) else weight
        if not ctx.rows.where(~F.coalesce(own > 0, F.lit(False))).isEmpty():
            raise ValueError("a weight must be positive on every object")
        measured = staged(ctx.rows.groupBy("mask").agg(F.sum(own).cast("long").alias("weight")))
    total = ctx.n_objects if measured is None else int(measured.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0])
    least = ctx.threshold(minsupp) if measured is None else -(-int(minsupp * total) // 1)
    shape, steps = "mask long, k int, support_cnt long", "k int, candidates long, keys long, weighed long, inferred long"
    border = spark.createDataFrame([], shape)
    if total < least:
        empty = spark.createDataFrame([], f"{shape}, closure long")
        return Mined(empty, empty.select(F.col("closure").alias("intent"), "support_cnt"), border, spark.createDataFrame([], steps))
    keys, weighed_all, trace = spark.createDataFrame([(0, 0, total)], shape), spark.createDataFrame([], shape), []
    candidates, n_candidates = ctx.attributes.select("mask", F.lit(total).cast("long").alias("least")), n
    k, n_keys, n_weighed = 0, 1, 0
    while n_candidates:
        k += 1
        level = weigh(ctx, candidates, measured, strategy, n_candidates).withColumn("k", F.lit(k))
        weighed, here = counted(level.withColumn("key", (F.col("support_cnt") != F.col("least")) & (F.col("support_cnt") >= least)), n_candidates)
        fresh, n_fresh = counted(weighed.where("key").select("mask", "k", "support_cnt"), here)
        trace.append((k, here, n_fresh, here))
        n_keys, n_weighed = n_keys + n_fresh, n_weighed + here
        keys, weighed_all = keys.unionAll(fresh), weighed_all.unionAll(weighed.select("mask", "k", "support_cnt"))
        if not n_fresh:
            break
        candidates, n_candidates = counted(next_candidates(fresh, n), min(n_fresh * n_fresh // 2, n_fresh * n))  # a key and one lower bit
    else:
        trace.append((k + 1, 0, 0, 0))
    keys, weighed_all = held(keys, n_keys), held(weighed_all, n_weighed)
    border = weighed_all.where(F.col("support_cnt") < least)
    done, inferred = close_keys(keys, weighed_all, border if least > 0 else None, n, n_keys)
    # A key of size k asks for unions of size k + 1.
    known = {r["k"] + 1: r["inferred"] for r in inferred.collect()}  # one row a level
    intents = done.select(F.col("closure").alias("intent"), "support_cnt").distinct()
    return Mined(done, intents, border, spark.createDataFrame([(*t, known.get(t[0], 0)) for t in trace], steps))


def iceberg(ctx: Context, minsupp: float | tuple[int, int], method: str = "keysets") -> DataFrame:
    """(intent, support_cnt) of the frequent concepts."""
    if method == "keysets":
        return mine_keys(ctx, minsupp).intents
    if method == "lectic":
        from latticework.operators.lectic import lectic_enumerate

        return lectic_enumerate(ctx, minsupp)
    from latticework.operators.concepts import intersection_fixpoint

    return intersection_fixpoint(ctx).where(F.col("support_cnt") >= ctx.threshold(minsupp))
