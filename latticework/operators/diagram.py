"""Diagrams: additive layout, nested views, node counts, zoom, export."""

from __future__ import annotations

import math
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.concepts import intersection_fixpoint
from latticework.operators.context import Context
from latticework.operators.derive import close_many
from latticework.plans.staging import broadcast_if_small, staged


def fan(ctx: Context) -> DataFrame:
    """(attr, vx, vy): default vectors of the irreducible attributes, fanned out below."""
    good = [r["attr"] for r in ctx.irreducible().where("irreducible").orderBy("attr").collect()]
    at = [math.pi * (i + 1) / (len(good) + 1) for i in range(len(good))]
    return ctx.spark.createDataFrame([(a, round(-math.cos(t), 6), round(-math.sin(t), 6)) for a, t in zip(good, at, strict=True)], "attr int, vx double, vy double")


def irr_of(ctx: Context, concepts: DataFrame) -> DataFrame:
    """(intent, irr): the irreducible attributes of each intent, as a mask."""
    keep = sum(bits.bit(r["attr"], ctx.n) for r in ctx.irreducible().where("irreducible").collect())
    return concepts.select("intent", F.col("intent").bitwiseAND(F.lit(keep).cast("long")).alias("irr"))


def additive_layout(ctx: Context, concepts: DataFrame, vectors: DataFrame | None = None) -> DataFrame:
    """(intent, x, y): each node at the sum of its irreducible attributes' vectors."""
    own = fan(ctx) if vectors is None else vectors
    parts = irr_of(ctx, concepts).select("intent", F.explode(bits.to_items(F.col("irr"), ctx.n)).alias("attr")).join(F.broadcast(own), "attr")
    sums = parts.groupBy("intent").agg(F.round(F.sum("vx"), 6).alias("x"), F.round(F.sum("vy"), 6).alias("y"))
    return concepts.select("intent").join(sums, "intent", "left").select("intent", F.coalesce("x", F.lit(0.0)).alias("x"), F.coalesce("y", F.lit(0.0)).alias("y"))


def split_views(ctx: Context, *parts: list[str]) -> list[Context]:
    """Sub-contexts of column sets that need not be disjoint."""
    return [ctx.restrict(p) for p in parts]


def part_mask(ctx: Context, attrs: list[str]) -> int:
    return sum(bits.bit(ctx.attrs.index(a) + 1, ctx.n) for a in attrs)


def embed(ctx: Context, concepts: DataFrame, outer: list[str], inner: list[str]) -> DataFrame:
    """(intent, outer, inner): where each concept stands in the product of the two views."""
    a, b = F.lit(part_mask(ctx, outer)).cast("long"), F.lit(part_mask(ctx, inner)).cast("long")
    return concepts.select("intent", F.col("intent").bitwiseAND(a).alias("outer"), F.col("intent").bitwiseAND(b).alias("inner"))


def check_sup_preserving(ctx: Context, concepts: DataFrame, outer: list[str], inner: list[str]) -> DataFrame:
    """(violations): joins of concepts must embed to joins of their images, and different concepts to different places."""
    own = embed(ctx, concepts, outer, inner)
    pairs = own.alias("x").join(own.alias("y"), F.col("x.intent") < F.col("y.intent"))
    join_ = pairs.select(F.col("x.intent").bitwiseAND(F.col("y.intent")).alias("intent"), F.col("x.outer").bitwiseAND(F.col("y.outer")).alias("o"), F.col("x.inner").bitwiseAND(F.col("y.inner")).alias("i"))
    wrong = join_.join(own, "intent").where("outer <> o or inner <> i")
    clash = own.groupBy("outer", "inner").count().where("count > 1")
    return wrong.select(F.lit(1)).unionAll(clash.select(F.lit(1))).agg(F.count(F.lit(1)).alias("violations"))


def nested_levels(ctx: Context, *views: list[str], minsupp: float | tuple[int, int] = 0) -> DataFrame:
    """(view1, ..., viewk, realised, closure, support_cnt): every node of the product of k views, outermost first.

    A node is realised if the union of its intents restricts back to itself in every view,
    i.e. it comes from a concept; the closure is the largest concept at or below it.
    """
    masks = [part_mask(ctx, v) for v in views]
    least = ctx.threshold(minsupp)
    nodes, names = None, [f"view{i}" for i in range(1, len(views) + 1)]
    for name, m in zip(names, masks, strict=True):
        within = F.lit(m).cast("long")
        lattice = intersection_fixpoint(Context(ctx.rows.select("obj", F.col("mask").bitwiseAND(within).alias("mask")), ctx.attrs)).where(F.col("support_cnt") >= least)
        # A view without an object that has all its columns still has its bottom: close within the view.
        own = lattice.select(F.col("intent").bitwiseAND(within).alias(name)).distinct()
        nodes = own if nodes is None else nodes.join(broadcast_if_small(staged(own)))  # the product, by intent
    whole = nodes.withColumn("mask", reduce(Column.bitwiseOR, [F.col(x) for x in names]))
    whole = whole.join(close_many(ctx, whole), "mask")
    fits = reduce(Column.__and__, [F.col("closure").bitwiseAND(F.lit(m).cast("long")) == F.col(x) for x, m in zip(names, masks, strict=True)])
    return whole.select(*names, fits.alias("realised"), "closure", "support_cnt").where(F.col("support_cnt") >= least)


def nested_view(ctx: Context, outer: list[str], inner: list[str], minsupp: float | tuple[int, int] = 0) -> DataFrame:
    """(outer, inner, realised, closure, support_cnt): ``nested_levels`` of two views."""
    return nested_levels(ctx, outer, inner, minsupp=minsupp).withColumnsRenamed({"view1": "outer", "view2": "inner"})


def nested_implications(ctx: Context, nested: DataFrame) -> DataFrame:
    """(premise, conclusion, support_cnt): what unrealised nodes tell: they fall to the largest realised node below."""
    own = nested.where("not realised").withColumn("premise", F.col("outer").bitwiseOR(F.col("inner")))
    return own.select("premise", bits.minus(F.col("closure"), F.col("premise")).alias("conclusion"), "support_cnt").distinct()


def reading_rules(ctx: Context, nested: DataFrame, outer: list[str], inner: list[str]) -> DataFrame:
    """(kind, premise, conclusion, support_cnt): all implications that a nested view shows.

    ``outer``: within the outer scale, from its own sets; ``inner``: within the inner scale,
    read at the topmost node; ``mixed``: from unrealised nodes to the largest realised one below.
    """
    from latticework.operators.rules import stem_basis

    out = nested_implications(ctx, nested).select(F.lit("mixed").alias("kind"), "premise", "conclusion", "support_cnt")
    for kind, attrs in (("outer", outer), ("inner", inner)):
        own = ctx.restrict(attrs)
        # From the view's own numbering back to the whole context's.
        back = lambda m, own=own, attrs=attrs: sum((F.when(m.bitwiseAND(F.lit(bits.bit(i, own.n))) != 0, F.lit(bits.bit(ctx.attrs.index(a) + 1, ctx.n))).otherwise(F.lit(0)).cast("long") for i, a in enumerate(attrs, 1)), F.lit(0).cast("long"))
        rules = stem_basis(own)
        out = out.unionAll(rules.select(F.lit(kind), back(F.col("premise")), back(bits.minus(F.col("closure"), F.col("premise"))), "support_cnt"))
    return out


def outer_line_kind(edges: DataFrame, nested: DataFrame) -> DataFrame:
    """(upper, lower, every_pair): may the outer line be drawn double, every upper node standing above every lower one?"""
    real = nested.where("realised")
    up = real.groupBy(F.col("outer").alias("upper")).agg(F.bit_or("inner").alias("all_upper"))
    low = real.groupBy(F.col("outer").alias("lower")).agg(F.bit_and("inner").alias("all_lower"))
    own = edges.select("upper", "lower").join(up, "upper").join(low, "lower")
    return own.select("upper", "lower", bits.contains(F.col("all_lower"), F.col("all_upper")).alias("every_pair"))


def node_counts(ctx: Context, concepts: DataFrame) -> DataFrame:
    """(intent, own_objects, support_cnt, percent): exact and accumulated counts of a view's nodes."""
    own = ctx.patterns.select(F.col("mask").alias("intent"), F.col("weight").alias("own_objects"))
    n = float(max(1, ctx.n_objects))
    return concepts.join(own, "intent", "left").select("intent", F.coalesce("own_objects", F.lit(0).cast("long")).alias("own_objects"), "support_cnt", (F.col("support_cnt") * 100.0 / F.lit(n)).alias("percent"))


def to_dot(ctx: Context, edges: DataFrame) -> DataFrame:
    """(place, value): the lines of a DOT graph with its brackets; sorting by place puts these first and last."""
    lines = edges.select(F.lit(1).alias("place"), F.format_string('  "%d" -> "%d";', "upper", "lower").alias("value"))
    ends = ctx.spark.createDataFrame([(0, "digraph lattice {"), (2, "}")], "place int, value string")
    return lines.unionAll(ends)


def write_diagram(ctx: Context, concepts: DataFrame, edges: DataFrame, path: str, fmt: str = "json") -> None:
    """Nodes, edges and layout as JSON lines, or the edges as a DOT graph (one file in order: a drawing is small)."""
    if fmt == "dot":
        to_dot(ctx, edges).coalesce(1).sortWithinPartitions("place", "value").select("value").write.mode("overwrite").text(path)
        return
    nodes = concepts.join(additive_layout(ctx, concepts), "intent").select(F.lit("node").alias("kind"), F.to_json(F.struct("intent", "support_cnt", bits.names(F.col("intent"), ctx.attrs).alias("names"), "x", "y")).alias("body"))
    lines = nodes.unionAll(edges.select(F.lit("edge"), F.to_json(F.struct("upper", "lower", "upper_cnt", "lower_cnt"))))
    lines.write.mode("overwrite").json(path)
