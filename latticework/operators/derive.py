"""Derivations and closures, one or many at a time."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.plans.planner import containment_join


def derive_objects(ctx: Context, objects: DataFrame) -> int:
    """The attributes that all given objects (column obj) share; of no object, all."""
    row = ctx.rows.join(objects.select("obj").distinct(), "obj", "left_semi").agg(F.coalesce(F.bit_and("mask"), F.lit(ctx.full))).first()
    return int(row[0])


def derive_attributes(ctx: Context, mask: int) -> DataFrame:
    """(obj) of all objects that have every attribute of ``mask``."""
    return ctx.rows.where(bits.contains(F.col("mask"), F.lit(mask))).select("obj")


def close(ctx: Context, mask: int) -> int:
    row = ctx.patterns.where(bits.contains(F.col("mask"), F.lit(mask))).agg(F.coalesce(F.bit_and("mask"), F.lit(ctx.full))).first()
    return int(row[0])


def close_many(ctx: Context, sets: DataFrame, strategy: str = "auto") -> DataFrame:
    """(mask, closure, support_cnt) of every set in ``sets`` (column mask); empty extents close to all."""
    pairs = containment_join(ctx.patterns, sets.select("mask").distinct(), ctx.n, strategy, ctx.n_patterns)
    found = pairs.groupBy("mask").agg(F.bit_and("row").alias("closure"), F.sum("weight").alias("support_cnt"))
    whole = sets.select("mask").distinct().join(found, "mask", "left")
    return whole.select("mask", F.coalesce("closure", F.lit(ctx.full)).alias("closure"), F.coalesce("support_cnt", F.lit(0).cast("long")).alias("support_cnt"))


def close_objects(ctx: Context, objects: DataFrame) -> DataFrame:
    return derive_attributes(ctx, derive_objects(ctx, objects))


def is_concept(ctx: Context, objects: DataFrame, mask: int) -> bool:
    """Are the objects the extent of ``mask`` and ``mask`` their intent?"""
    own = objects.select("obj").distinct()
    extent = derive_attributes(ctx, mask)
    return derive_objects(ctx, own) == mask and own.exceptAll(extent).isEmpty() and extent.exceptAll(own).isEmpty()


def support(ctx: Context, sets: DataFrame) -> DataFrame:
    """(mask, support_cnt)."""
    return close_many(ctx, sets).select("mask", "support_cnt")


def object_concepts(ctx: Context) -> DataFrame:
    """(intent, own_objects, support_cnt): the concept of each object pattern."""
    return close_many(ctx, ctx.patterns).join(ctx.patterns, "mask").select(F.col("mask").alias("intent"), F.col("weight").alias("own_objects"), "support_cnt")


def attribute_concepts(ctx: Context) -> DataFrame:
    """(attr, intent, support_cnt): the greatest concept that has each attribute."""
    return close_many(ctx, ctx.attributes).join(F.broadcast(ctx.attributes), "mask").select("attr", F.col("closure").alias("intent"), "support_cnt")


def all_sets(ctx: Context, most: int = 20) -> DataFrame:
    """All attribute sets; guarded, as there are 2 to the n."""
    if ctx.n > most:
        raise ValueError(f"{ctx.n} attributes give 2**{ctx.n} sets; the limit is {most}")
    return ctx.spark.range(1 << ctx.n).select(F.col("id").alias("mask"))


def closure_classes(ctx: Context) -> DataFrame:
    """(closure, members, least_size, support_cnt): sets with the same closure, whose smallest members are key sets."""
    own = close_many(ctx, all_sets(ctx, 16))
    return own.groupBy("closure").agg(F.count(F.lit(1)).alias("members"), F.min(bits.size(F.col("mask"))).cast("long").alias("least_size"), F.max("support_cnt").alias("support_cnt"))


def check_galois(ctx: Context, sets: DataFrame) -> DataFrame:
    """(law, violations) of the derivation laws on the attribute side over the sampled ``sets``."""
    one = close_many(ctx, sets)
    twice = close_many(ctx, one.select(F.col("closure").alias("mask"))).select(F.col("mask").alias("closure"), F.col("closure").alias("again"), F.col("support_cnt").alias("again_cnt"))
    both = one.join(twice, "closure")
    pairs = one.alias("x").join(one.alias("y"), bits.contains(F.col("y.mask"), F.col("x.mask")))
    part = lambda name, df: df.select(F.lit(name).alias("law"), F.count(F.lit(1)).alias("violations"))
    out = part("set lies in its closure", both.where(~bits.contains(F.col("closure"), F.col("mask"))))
    out = out.unionAll(part("closing twice changes nothing", both.where("again <> closure")))
    out = out.unionAll(part("closure keeps the extent", both.where("again_cnt <> support_cnt")))
    out = out.unionAll(part("larger sets have larger closures", pairs.where(~bits.contains(F.col("y.closure"), F.col("x.closure")))))
    return out.unionAll(part("larger sets have smaller extents", pairs.where("y.support_cnt > x.support_cnt")))
