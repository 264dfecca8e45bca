"""Rules and bases of contexts wider than a mask, over sorted item arrays.

Everything is read off the frequent item sets (``itemsets.wide_itemsets`` or ``dense_itemsets``), which hold their
own supports: a set's closure adds each item that leaves its support unchanged, closed sets
are those that add none, neighbours are the least closures of one more item, and
pseudo-closed sets are found size by size. All joins are equi-joins on arrays.
"""

from __future__ import annotations

from fractions import Fraction

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from latticework.plans.staging import broadcast_if_small, staged


def _without_one(items: Column) -> Column:
    """All subsets one smaller, in order."""
    return F.transform(F.sequence(F.lit(1), F.size(items)), lambda p: F.concat(F.slice(items, F.lit(1), p - 1), F.slice(items, p + 1, F.size(items))))


def _empty() -> Column:
    return F.array().cast("array<bigint>")


def with_empty(sets: DataFrame, total: int) -> DataFrame:
    """The item sets and the empty set, which all objects have."""
    return sets.select("items", "support_cnt").unionAll(sets.sparkSession.range(1).select(_empty(), F.lit(total).cast("long")))


def closures(sets: DataFrame) -> DataFrame:
    """(items, support_cnt, closure) of frequent sets (the empty one among them): plus each item that keeps the support."""
    larger = sets.where(F.size("items") > 0).select("items", "support_cnt", F.explode(_without_one(F.col("items"))).alias("part"))
    same = sets.select(F.col("items").alias("part"), F.col("support_cnt").alias("cnt"))
    adds = larger.join(same, "part").where("cnt = support_cnt").select("part", F.array_except("items", "part")[0].alias("i"))
    grown = adds.groupBy(F.col("part").alias("items")).agg(F.collect_set("i").alias("more"))  # at most the items of one closed set
    return sets.join(grown, "items", "left").select("items", "support_cnt", F.array_sort(F.concat("items", F.coalesce("more", _empty()))).alias("closure"))


def neighbours(closed: DataFrame) -> DataFrame:
    """(upper, lower, upper_cnt, lower_cnt): direct neighbours among the closed frequent sets; ``closed``: ``closures`` of all sets."""
    own = closed.where(F.col("items") == F.col("closure")).select("items", "support_cnt")
    steps = closed.where(F.size("items") > 0).select("closure", F.col("support_cnt").alias("lower_cnt"), F.explode(_without_one(F.col("items"))).alias("items"))
    children = staged(steps.join(own, "items").where("lower_cnt < support_cnt").select(F.col("items").alias("upper"), F.col("closure").alias("lower"), F.col("support_cnt").alias("upper_cnt"), "lower_cnt").distinct())
    a, b = children.alias("a"), children.alias("b")
    inner = (F.col("a.upper") == F.col("b.upper")) & (F.size("b.lower") < F.size("a.lower")) & (F.size(F.array_except("b.lower", "a.lower")) == 0)
    larger = a.join(b, inner).select(F.col("a.upper").alias("upper"), F.col("a.lower").alias("lower")).distinct()
    return children.join(larger, ["upper", "lower"], "left_anti")


def stem_basis(closed: DataFrame) -> DataFrame:
    """(premise, closure, support_cnt): the frequent pseudo-closed sets, size by size."""
    open_ = staged(closed.where(F.col("items") != F.col("closure")).withColumn("k", F.size("items")))
    found = staged(open_.where("k = 0"))
    most = open_.agg(F.coalesce(F.max("k"), F.lit(0))).first()[0]
    for k in range(1, most + 1):
        below = broadcast_if_small(found.select(F.col("items").alias("q"), F.col("closure").alias("qc")))
        level = open_.where(F.col("k") == k)
        bad = level.join(below, (F.size(F.array_except("q", "items")) == 0) & (F.size(F.array_except("qc", "items")) > 0)).select("items").distinct()
        found = staged(found.unionAll(level.join(bad, "items", "left_anti")))
    return found.select(F.col("items").alias("premise"), "closure", "support_cnt")


def all_rules(sets: DataFrame, minconf: float | tuple[int, int]) -> DataFrame:
    """(u, premise, premise_cnt, support_cnt) of every rule premise -> u minus premise over the confidence; premises shrink from those that pass."""
    least = Fraction(*minconf) if isinstance(minconf, tuple) else Fraction(str(minconf))
    counts = sets.where(F.size("items") > 0).select(F.col("items").alias("premise"), F.col("support_cnt").alias("premise_cnt"))
    level = sets.select(F.col("items").alias("u"), "support_cnt", F.col("items").alias("premise"))
    found = None
    while True:
        smaller = level.where(F.size("premise") > 1).select("u", "support_cnt", F.explode(_without_one(F.col("premise"))).alias("premise")).distinct()
        level = staged(smaller.join(counts, "premise").where(F.col("support_cnt") * least.denominator >= F.col("premise_cnt") * least.numerator).select("u", "premise", "premise_cnt", "support_cnt"))
        if level.isEmpty():
            return level if found is None else found
        found = level if found is None else found.unionAll(level)


def least_count(minsupp: float, total: int) -> int:
    share = Fraction(str(minsupp))
    return max(1, -(-share.numerator * total // share.denominator))


def basis_report(frequent: DataFrame, total: int, minsupp: float, minconfs: list[float]) -> DataFrame:
    """The rule table of a wide context from its frequent sets: exact rules, stem basis, approximate rules, neighbour basis for each minconf."""
    sets = staged(with_empty(frequent, total))
    closed = staged(closures(sets))
    edges, stem = staged(neighbours(closed)), stem_basis(closed).count()
    # The rules of the least confidence hold those of every larger one.
    found = staged(all_rules(sets.where(F.size("items") > 0), min(minconfs)))
    rows = []
    for c in minconfs:
        conf = Fraction(str(c))
        over = lambda s, p: F.col(s) * conf.denominator >= F.col(p) * conf.numerator  # noqa: B023, E731
        exact, near = found.where(over("support_cnt", "premise_cnt")).agg(F.count_if(F.col("support_cnt") == F.col("premise_cnt")), F.count_if(F.col("support_cnt") < F.col("premise_cnt"))).first()
        rows.append((float(minsupp) * 100, exact, stem, float(c) * 100, near, edges.where(F.size("upper") > 0).where(over("lower_cnt", "upper_cnt")).count()))
    return frequent.sparkSession.createDataFrame(rows, "minsupp_pct double, exact_rules long, stem_basis long, minconf_pct double, approximate_rules long, neighbour_basis long")
