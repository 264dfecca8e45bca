"""How sets meet the rows that contain them.

``(row & set) = set`` is no equality, so Spark would take a nested loop of any size. Ways,
chosen by checked sizes:

* ``broadcast``: the patterns or else the sets, if under the limit, are broadcast and
  tested in generated code;
* ``anchor``: every set is keyed by its rarest attribute, every row by the anchors
  it holds, and the two meet in an equi-join that adaptive execution can split;
* ``pairs``: the same by the two rarest attributes, for rows that average at most
  ``PAIR_BITS`` attributes: keys are many, so no single one holds the dense sets;
* ``subsets``: rows are expanded to their subsets of the sizes asked for and meet by
  equality; for short rows (asked for by name, guarded by ``SUBSET_BITS``).
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.plans.staging import BROADCAST_ROWS, small


#: Average attributes of a row up to which it is keyed by pairs, and the largest row that is expanded to subsets.
PAIR_BITS, SUBSET_BITS = 16, 20


def choose(patterns: DataFrame, sets: DataFrame, rows: int = BROADCAST_ROWS, n_patterns: int | None = None, n_sets: int | None = None) -> str:
    """Which way to take. Known counts cost nothing; the staged patterns are checked before the sets, which may be a plan."""
    if (n_patterns <= rows) if n_patterns is not None else small(patterns, rows):
        return "broadcast patterns"
    if (n_sets <= rows) if n_sets is not None else small(sets, rows):
        return "broadcast sets"
    return "auto"


def _by_pairs(own: DataFrame, sets: DataFrame, n: int, order: list[int]) -> DataFrame:
    """The equi-join on a set's two rarest attributes (of a single one or none on that)."""
    zero = F.lit(0).cast("long")
    rarest = lambda m: F.coalesce(*[F.when(m.bitwiseAND(F.lit(b)) != 0, F.lit(b)) for b in order], F.lit(0)).cast("long")
    keyed = sets.withColumn("anchor", rarest(F.col("mask"))).withColumn("anchor", F.col("anchor").bitwiseOR(rarest(bits.minus(F.col("mask"), F.col("anchor")))))
    singles = bits.single_bits(F.col("row"), n)
    pairs = F.flatten(F.transform(singles, lambda x: F.transform(F.filter(singles, lambda y: y > x), lambda y: x.bitwiseOR(y))))
    spread = own.withColumn("anchor", F.explode(F.concat(F.array(zero), singles, pairs)))
    return spread.join(keyed, "anchor").where(bits.contains(F.col("row"), F.col("mask"))).drop("anchor")


def _by_subsets(own: DataFrame, sets: DataFrame, n: int) -> DataFrame:
    """Every row's subsets, level by level from the empty one, met by equality."""
    widest = own.agg(F.coalesce(F.max(bits.size(F.col("row"))), F.lit(0))).first()[0]
    if widest > SUBSET_BITS:
        raise ValueError(f"a row has {widest} attributes; subsets are for rows of at most {SUBSET_BITS}")
    least, most = sets.agg(F.coalesce(F.min(bits.size(F.col("mask"))), F.lit(0)), F.coalesce(F.max(bits.size(F.col("mask"))), F.lit(-1))).first()
    level, out = own.withColumn("mask", F.lit(0).cast("long")), None
    for k in range(most + 1):
        if k:
            # A subset grows by attributes below its lowest one only, so each is made once.
            below = F.when(F.col("mask") == 0, F.lit((1 << n) - 1).cast("long")).otherwise(F.col("mask").bitwiseAND(-F.col("mask")) - 1)
            level = level.select("row", "weight", "mask", F.explode(bits.single_bits(F.col("row").bitwiseAND(below), n)).alias("b")).select("row", "weight", F.col("mask").bitwiseOR(F.col("b")).alias("mask"))
        if k >= least:
            out = level if out is None else out.unionAll(level)
    out = level.limit(0) if out is None else out
    return out.join(sets, "mask").select(*sets.columns, "row", "weight")


def containment_join(patterns: DataFrame, sets: DataFrame, n: int, strategy: str = "auto", n_patterns: int | None = None, n_sets: int | None = None) -> DataFrame:
    """(mask, row, weight) for each set and each pattern that contains it, with any further columns of the sets."""
    own = patterns.select(F.col("mask").alias("row"), "weight")
    held = bits.contains(F.col("row"), F.col("mask"))
    if strategy in ("auto", "broadcast"):
        strategy = choose(patterns, sets, n_patterns=n_patterns, n_sets=n_sets)
    if strategy == "broadcast patterns":
        return sets.join(F.broadcast(own), held)
    if strategy == "broadcast sets":
        return own.join(F.broadcast(sets), held)
    if strategy == "subsets":
        return _by_subsets(own, sets, n)
    if strategy not in ("anchor", "pairs", "auto", "broadcast"):
        raise ValueError(f"no way called {strategy}")
    frequency = {r["b"]: r["n"] for r in own.select(F.explode(bits.single_bits(F.col("row"), n)).alias("b"), "weight").groupBy("b").agg(F.sum("weight").alias("n")).collect()}  # at most n rows
    order = sorted((1 << p for p in range(n)), key=lambda b: (frequency.get(b, 0), b))
    if strategy != "anchor":
        size, rows = own.agg(F.sum(bits.size(F.col("row"))), F.count(F.lit(1))).first()
        if strategy == "pairs" or (rows and size <= PAIR_BITS * rows):
            return _by_pairs(own, sets, n, order)
    anchor = F.coalesce(*[F.when(F.col("mask").bitwiseAND(F.lit(b)) != 0, F.lit(b)) for b in order], F.lit(0)).cast("long")
    keyed = sets.withColumn("anchor", anchor)
    spread = own.withColumn("anchor", F.explode(F.concat(F.array(F.lit(0).cast("long")), bits.single_bits(F.col("row"), n))))
    return spread.join(keyed, "anchor").where(held).drop("anchor")
