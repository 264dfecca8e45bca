"""Formal contexts: objects by attributes, kept as weighted row patterns."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.plans.staging import staged


@dataclass
class Context:
    """``rows``: (obj, mask), one row an object; ``attrs``: names in lectic order; ``sources``: where each comes from."""

    rows: DataFrame
    attrs: list[str]
    sources: list[str] = field(default_factory=list)

    def __post_init__(self) -> None:
        if len(self.attrs) > bits.MOST_ATTRIBUTES:
            raise ValueError(f"masks hold {bits.MOST_ATTRIBUTES} attributes; restrict the view or mine item arrays (operators.wide)")

    @property
    def n(self) -> int:
        return len(self.attrs)

    @property
    def full(self) -> int:
        return bits.full(self.n)

    @property
    def spark(self) -> SparkSession:
        return self.rows.sparkSession

    @cached_property
    def patterns(self) -> DataFrame:
        """(mask, weight): equal rows merged; one partial and one final aggregate, then staged."""
        return staged(self.rows.groupBy("mask").agg(F.count(F.lit(1)).alias("weight")))

    @cached_property
    def n_patterns(self) -> int:
        return self.patterns.count()

    @cached_property
    def n_objects(self) -> int:
        return int(self.patterns.agg(F.coalesce(F.sum("weight"), F.lit(0))).first()[0])

    def threshold(self, minsupp: float | tuple[int, int]) -> int:
        """Least count for a support of ``minsupp``: a ratio as (numerator, denominator), or a float read as a decimal."""
        from fractions import Fraction

        share = Fraction(*minsupp) if isinstance(minsupp, tuple) else Fraction(str(minsupp))
        return -(-share.numerator * self.n_objects // share.denominator)

    @cached_property
    def attributes(self) -> DataFrame:
        """(attr, name, source, mask)."""
        rows = [(i, a, self.sources[i - 1] if self.sources else None, bits.bit(i, self.n)) for i, a in enumerate(self.attrs, 1)]
        return self.spark.createDataFrame(rows, "attr int, name string, source string, mask long")

    @classmethod
    def from_predicates(cls, df: DataFrame, obj: str | Column, predicates: dict[str, Column | str], sources: list[str] | None = None) -> Context:
        """One object a row; a null predicate is no cross."""
        n = len(predicates)
        mask = F.lit(0).cast("long")
        for i, p in enumerate(predicates.values(), 1):
            mask = mask.bitwiseOR(F.when(F.expr(p) if isinstance(p, str) else p, F.lit(bits.bit(i, n)).cast("long")).otherwise(F.lit(0).cast("long")))
        own = F.col(obj) if isinstance(obj, str) else obj
        return cls(df.select(own.cast("long").alias("obj"), mask.alias("mask")), list(predicates), sources or [])

    from_booleans = from_predicates

    @classmethod
    def grouped(cls, df: DataFrame, obj: str, predicates: dict[str, Column | str], sources: list[str] | None = None) -> Context:
        """Objects are groups; a cross where any row (or an aggregate predicate) of the group holds."""
        ctx = cls.from_predicates(df, obj, predicates, sources)
        return cls(ctx.rows.groupBy("obj").agg(F.bit_or("mask").alias("mask")), ctx.attrs, ctx.sources)

    @classmethod
    def from_incidence(cls, df: DataFrame, obj: str, attr: str, attrs: list[str] | None = None) -> Context:
        """Rows (object, attribute value); the attributes are the given or the distinct values (checked to fit a mask)."""
        if attrs is None:
            attrs = [r[0] for r in df.select(F.col(attr).cast("string")).where(F.col(attr).isNotNull()).distinct().orderBy(attr).limit(bits.MOST_ATTRIBUTES + 1).collect()]
        return cls.grouped(df, obj, {a: F.col(attr).cast("string") == a for a in attrs})

    @classmethod
    def from_transactions(cls, df: DataFrame, tid: str, items: str, attrs: list[str] | None = None) -> Context:
        """Rows (id, array of items)."""
        if attrs is None:
            attrs = [r[0] for r in df.select(F.explode(items).cast("string").alias("a")).distinct().orderBy("a").limit(bits.MOST_ATTRIBUTES + 1).collect()]
        return cls.from_predicates(df, tid, {a: F.array_contains(F.col(items).cast("array<string>"), a) for a in attrs})

    # C16, C17: new contexts from old ones

    def restrict(self, attrs: list[str]) -> Context:
        """The columns ``attrs`` only, in the given order."""
        mask = F.lit(0).cast("long")
        for i, a in enumerate(attrs, 1):
            mask = mask.bitwiseOR(F.when(F.col("mask").bitwiseAND(F.lit(bits.bit(self.attrs.index(a) + 1, self.n))) != 0, F.lit(bits.bit(i, len(attrs))).cast("long")).otherwise(F.lit(0).cast("long")))
        return Context(self.rows.select("obj", mask.alias("mask")), list(attrs), [self.sources[self.attrs.index(a)] for a in attrs] if self.sources else [])

    def zoom(self, within: int) -> Context:
        """The objects that have all attributes of ``within``."""
        return Context(self.rows.where(bits.contains(F.col("mask"), F.lit(within))), self.attrs, self.sources)

    def appose(self, other: Context) -> Context:
        """Columns side by side, objects joined by id (absent ones have no cross)."""
        joined = self.rows.join(other.rows.withColumnRenamed("mask", "right"), "obj", "full")
        zero = F.lit(0).cast("long")
        mask = F.shiftleft(F.coalesce("mask", zero), other.n).bitwiseOR(F.coalesce("right", zero))
        return Context(joined.select("obj", mask.alias("mask")), self.attrs + other.attrs, self.sources + other.sources)

    def subpose(self, other: Context) -> Context:
        """Rows below each other, over the same columns."""
        if self.attrs != other.attrs:
            raise ValueError("subposition needs equal columns")
        return Context(self.rows.unionByName(other.rows), self.attrs, self.sources)

    def transpose(self) -> Context:
        """Objects become attributes (at most as many as a mask holds)."""
        objects = [r[0] for r in self.rows.select("obj").orderBy("obj").limit(bits.MOST_ATTRIBUTES + 1).collect()]
        long_ = self.rows.select("obj", F.explode(bits.to_items(F.col("mask"), self.n)).alias("attr"))
        ctx = Context.grouped(long_, "attr", {str(o): F.col("obj") == o for o in objects})
        every = self.attributes.select(F.col("attr").cast("long").alias("obj"))
        return Context(every.join(ctx.rows, "obj", "left").select("obj", F.coalesce("mask", F.lit(0).cast("long")).alias("mask")), ctx.attrs)

    def _closures(self) -> list[int]:
        """The closure of each single attribute, from one aggregate; an attribute of no object closes to all."""
        own = [F.bit_and(F.when(F.col("mask").bitwiseAND(F.lit(bits.bit(i, self.n))) != 0, F.col("mask"))) for i in range(1, self.n + 1)]
        return [self.full if m is None else int(m) for m in self.patterns.agg(*own).first()] if self.n else []

    def clarify(self) -> tuple[Context, dict[str, str]]:
        """Equal columns merged into the first; the mapping from each attribute to its keeper.

        Two columns are equal if each lies in the other's closure, i.e. if the closures are equal.
        """
        first: dict[int, str] = {}
        keeper = {a: first.setdefault(c, a) for a, c in zip(self.attrs, self._closures(), strict=True)}
        return self.restrict(list(dict.fromkeys(keeper.values()))), keeper

    def irreducible(self, mode: str = "lattice") -> DataFrame:
        """(attr, name, irreducible). ``lattice``: not the meet of all larger columns; ``pairwise``: not the meet of two others.

        A column is the meet of others if no row without it has all of them. ``lattice``
        is one more aggregate; ``pairwise`` gathers, for each column and each larger one, what
        the rows with the larger alone share: a group each at most, combined on the map side.
        """
        closures, n = self._closures(), self.n
        own = [bits.bit(i, n) for i in range(1, n + 1)]
        if mode == "lattice":
            larger = [c & ~sum(b for b, d in zip(own, closures, strict=True) if d == c) for c in closures]
            free = [F.max((bits.contains(F.col("mask"), F.lit(m)) & (F.col("mask").bitwiseAND(F.lit(b)) == 0)).cast("int")) for b, m in zip(own, larger, strict=True)]
            good = [bool(x) for x in self.patterns.agg(*free).first()] if n else []
        else:
            absent = self.patterns.select("mask", F.explode(bits.absent_bits(F.col("mask"), n)).alias("without"))
            met = absent.select("without", "mask", F.explode(bits.single_bits(F.col("mask"), n)).alias("other")).groupBy("without", "other").agg(F.bit_or("mask").alias("together"))
            together = {(r["without"], r["other"]): r["together"] for r in met.collect()}  # at most n * n rows
            good = []
            for b, c in zip(own, closures, strict=True):
                others = [x for x in own if x != b and x & c]
                good.append(all(together.get((b, x), 0) & y for x in others for y in others))
        return self.spark.createDataFrame([(i + 1, a, g) for i, (a, g) in enumerate(zip(self.attrs, good, strict=True))], "attr int, name string, irreducible boolean")

    def reduce(self, mode: str = "lattice") -> Context:
        """Clarified, without reducible columns."""
        plain, _ = self.clarify()
        kept = [r["name"] for r in plain.irreducible(mode).where("irreducible").orderBy("attr").collect()]
        return plain.restrict(kept)
