"""The lattice of concepts: order, meets, joins, covers, labels and checks."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.operators.derive import attribute_concepts, close_many, object_concepts


def subconcept(a: Column, b: Column) -> Column:
    """Is the concept of intent ``a`` below that of ``b``?"""
    return bits.contains(a, b)


def subconcept_pairs(concepts: DataFrame) -> DataFrame:
    """(lower, upper) of all comparable pairs of different concepts (for small lattices)."""
    a, b = concepts.select(F.col("intent").alias("lower")), concepts.select(F.col("intent").alias("upper"))
    return a.join(b, (F.col("lower") != F.col("upper")) & bits.contains(F.col("lower"), F.col("upper")))


def meet(ctx: Context, groups: DataFrame) -> DataFrame:
    """(grp, intent, support_cnt): infimum of each group's concepts (columns grp, intent)."""
    unions = groups.groupBy("grp").agg(F.bit_or("intent").alias("mask"))
    return unions.join(close_many(ctx, unions), "mask").select("grp", F.col("closure").alias("intent"), "support_cnt")


def join(ctx: Context, groups: DataFrame) -> DataFrame:
    """(grp, intent, support_cnt): supremum of each group's concepts; a meet of intents is closed."""
    commons = groups.groupBy("grp").agg(F.bit_and("intent").alias("mask"))
    return commons.join(close_many(ctx, commons), "mask").select("grp", F.col("closure").alias("intent"), "support_cnt")


def check_lattice(ctx: Context, concepts: DataFrame) -> DataFrame:
    """(problem, violations): pairwise meets of intents must be present, and so must the full set's closure."""
    own = concepts.select("intent")
    pairs = own.alias("x").join(own.alias("y"), F.col("x.intent") < F.col("y.intent")).select(F.col("x.intent").bitwiseAND(F.col("y.intent")).alias("intent")).distinct()
    missing = pairs.join(own, "intent", "left_anti").agg(F.count(F.lit(1)).alias("violations")).select(F.lit("supremum missing").alias("problem"), "violations")
    bottom = own.agg((1 - F.max((F.col("intent") == ctx.full).cast("long"))).alias("violations")).select(F.lit("bottom missing").alias("problem"), F.coalesce("violations", F.lit(1).cast("long")).alias("violations"))
    return missing.unionAll(bottom)


def cover_edges(ctx: Context, concepts: DataFrame, method: str = "closures") -> DataFrame:
    """(upper, lower, upper_cnt, lower_cnt): direct neighbours.

    ``closures``: a neighbour below closes the intent and one more attribute, and is
    minimal among these: concepts times attributes, no self join of the lattice. A
    child set that is no concept of the (iceberg) frame is left out. ``pairs``: pairs without a concept between.
    """
    if method == "pairs":
        own = subconcept_pairs(concepts)
        between = own.alias("x").join(own.alias("y"), F.col("x.upper") == F.col("y.lower")).select(F.col("x.lower").alias("lower"), F.col("y.upper").alias("upper")).distinct()
        edges = own.join(between, ["lower", "upper"], "left_anti")
    else:
        steps = concepts.select("intent", F.explode(bits.absent_bits(F.col("intent"), ctx.n)).alias("b")).select("intent", F.col("intent").bitwiseOR(F.col("b")).alias("mask"))
        closed = close_many(ctx, steps)
        children = steps.join(closed, "mask").select(F.col("intent").alias("upper"), F.col("closure").alias("lower")).distinct()
        children = children.join(concepts.select(F.col("intent").alias("lower")), "lower", "left_semi")
        larger = children.alias("x").join(children.alias("y"), (F.col("x.upper") == F.col("y.upper")) & (F.col("x.lower") != F.col("y.lower")) & bits.contains(F.col("x.lower"), F.col("y.lower"))).select(F.col("x.upper").alias("upper"), F.col("x.lower").alias("lower")).distinct()
        edges = children.join(larger, ["upper", "lower"], "left_anti")
    up = concepts.select(F.col("intent").alias("upper"), F.col("support_cnt").alias("upper_cnt"))
    low = concepts.select(F.col("intent").alias("lower"), F.col("support_cnt").alias("lower_cnt"))
    return edges.join(up, "upper").join(low, "lower").select("upper", "lower", "upper_cnt", "lower_cnt")


def labels(ctx: Context, concepts: DataFrame) -> DataFrame:
    """(intent, attr_labels, own_objects): each attribute at its greatest, each object at its smallest concept."""
    at = attribute_concepts(ctx).groupBy("intent").agg(F.array_sort(F.collect_list("attr")).alias("attr_labels"))
    objects = object_concepts(ctx).select("intent", "own_objects")
    return concepts.select("intent").join(at, "intent", "left").join(objects, "intent", "left").select("intent", F.coalesce("attr_labels", F.array().cast("array<int>")).alias("attr_labels"), F.coalesce("own_objects", F.lit(0).cast("long")).alias("own_objects"))


def check_diagram(ctx: Context, concepts: DataFrame, edges: DataFrame, marks: DataFrame) -> DataFrame:
    """(problem, violations) of the hand-drawing checklist."""
    up = edges.groupBy(F.col("lower").alias("intent")).count().where("count = 1").join(marks, "intent").where("size(attr_labels) = 0")
    down = edges.groupBy(F.col("upper").alias("intent")).count().where("count = 1").join(marks, "intent").where("own_objects = 0")
    wrong = object_concepts(ctx).join(concepts.select("intent"), "intent", "left_anti")
    one = lambda name, df: df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(name).alias("problem"), "violations")
    out = check_lattice(ctx, concepts).unionAll(one("one upper neighbour but no attribute label", up))
    return out.unionAll(one("one lower neighbour but no object label", down)).unionAll(one("object without a node", wrong))


def diff(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("intent").exceptAll(b.select("intent"))


def common(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("intent").intersect(b.select("intent"))


def union(a: DataFrame, b: DataFrame) -> DataFrame:
    return a.select("intent").union(b.select("intent")).distinct()


def clusters(ctx: Context, concepts: DataFrame, top: int) -> DataFrame:
    """(rank, intent, support_cnt, obj): the ``top`` largest concepts as overlapping clusters with their members."""
    ranked = concepts.orderBy(F.desc("support_cnt"), "intent").limit(top)
    from pyspark.sql import Window

    ranked = ranked.withColumn("rank", F.row_number().over(Window.orderBy(F.desc("support_cnt"), "intent")))  # at most ``top`` rows
    return ctx.rows.join(F.broadcast(ranked), bits.contains(F.col("mask"), F.col("intent"))).select("rank", "intent", "support_cnt", "obj")
