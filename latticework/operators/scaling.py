"""Conceptual scaling: many-valued tables to contexts by elementary or own scales."""

from __future__ import annotations

import json
from dataclasses import asdict, dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.operators.context import Context


@dataclass
class Scale:
    """Attribute names with the test each stands for, as SQL with ``{c}`` for the value column."""

    kind: str
    tests: dict[str, str] = field(default_factory=dict)

    def predicates(self, col: str) -> dict[str, Column]:
        """Catalyst predicates on a column; a null value has no attribute."""
        return {f"{col} {name}": F.expr(test.format(c=f"`{col}`")) for name, test in self.tests.items()}

    @classmethod
    def from_table(cls, values: list, attrs: list[str], crosses: list[list[bool]]) -> Scale:
        """Any context whose objects are the values."""
        return cls("table", {a: "{c} IN (" + (", ".join(_literal(v) for v, row in zip(values, crosses, strict=True) if row[k]) or "NULL") + ")" for k, a in enumerate(attrs)})


def _literal(v) -> str:
    return "'" + v.replace("'", "''") + "'" if isinstance(v, str) else str(v)


def nominal(values: list) -> Scale:
    return Scale("nominal", {f"= {v}": f"{{c}} = {_literal(v)}" for v in values})


def ordinal(cuts: list, direction: str = "ge") -> Scale:
    sign = {"ge": ">=", "le": "<="}[direction]
    return Scale("ordinal", {f"{sign} {v}": f"{{c}} {sign} {_literal(v)}" for v in cuts})


def interordinal(cuts: list) -> Scale:
    return Scale("interordinal", ordinal(cuts, "le").tests | ordinal(cuts, "ge").tests)


def biordinal(low: list, high: list) -> Scale:
    return Scale("biordinal", ordinal(low, "le").tests | ordinal(high, "ge").tests)


def dichotomic(yes=1, no=0) -> Scale:
    return Scale("dichotomic", nominal([yes, no]).tests)


def plain_scale(df: DataFrame, obj: str | Column, scales: dict[str, Scale]) -> Context:
    """The derived context: each column replaced by its scale's attributes, all in one projection."""
    predicates, sources = {}, []
    for col, scale in scales.items():
        own = scale.predicates(col)
        predicates |= own
        sources += [col] * len(own)
    return Context.from_predicates(df, obj, predicates, sources)


def view(df: DataFrame, obj: str | Column, scales: dict[str, Scale], cols: list[str]) -> Context:
    """A few scales at a time; only their columns are read."""
    return plain_scale(df, obj, {c: scales[c] for c in cols})


def cuts_from(df: DataFrame, col: str, how: str, k: int = 4) -> list[float]:
    """Cuts of a numeric column: ``width``, ``quantile`` (approximate, one pass), or ``distinct`` (an error beyond k values)."""
    if how == "width":
        low, high = df.agg(F.min(col), F.max(col)).first()
        return [] if low is None else [float(low + (high - low) * i / k) for i in range(1, k)]
    if how == "quantile":
        return [float(x) for x in df.agg(F.percentile_approx(col, [i / k for i in range(1, k)], 10_000)).first()[0] or []]
    found = [r[0] for r in df.select(col).where(F.col(col).isNotNull()).distinct().orderBy(col).limit(k + 1).collect()]
    if len(found) > k:
        raise ValueError(f"{col} has more than {k} values; cut it by width or quantile")
    return found


def check_functional(triples: DataFrame, obj: str = "g", attr: str = "m", value: str = "w") -> DataFrame:
    """(obj, attr, values) where an object has several values of one attribute."""
    return triples.groupBy(obj, attr).agg(F.count_distinct(value).alias("values")).where("values > 1")


def to_triples(df: DataFrame, obj: str, cols: list[str]) -> DataFrame:
    """Wide to (g, m, w); undefined values have no row."""
    return df.select(F.col(obj).alias("g"), *[F.col(c).cast("string").alias(c) for c in cols]).unpivot("g", cols, "m", "w").where("w is not null")


def from_triples(triples: DataFrame, cols: list[str]) -> DataFrame:
    return triples.groupBy("g").pivot("m", cols).agg(F.min("w"))


def scale_context(spark: SparkSession, scale: Scale, values: list) -> Context:
    """The scale itself as a context of its values."""
    kind = "string" if values and isinstance(values[0], str) else "double"
    df = spark.createDataFrame([(i, v if kind == "string" else float(v)) for i, v in enumerate(values)], f"obj long, v {kind}")
    return Context.from_predicates(df, "obj", scale.predicates("v"))


def check_scale(spark: SparkSession, scale: Scale, values: list) -> dict[str, int]:
    """The shape that tells the elementary scales apart, as counts and 0 or 1; ``values`` ascend.

    ``chain``: the intents form a chain (ordinal). ``partition``: each value has one attribute
    of its own (nominal). ``intervals``: every extent of a concept is an interval of the values, and
    every interval is one (interordinal). ``ranked_halves``: the attributes cut into two chains
    that share no value and cover all (biordinal). ``complement``: two attributes that
    exclude each other and cover all (dichotomic).
    """
    from latticework.operators.concepts import intersection_fixpoint

    ctx = scale_context(spark, scale, values)
    rows = {r["obj"]: r["mask"] for r in ctx.rows.collect()}  # one row a value of the scale
    own = [rows[i] for i in range(len(values))]
    concepts = [r[0] for r in intersection_fixpoint(ctx).select("intent").collect()]
    extents = {tuple(i for i, m in enumerate(own) if m & c == c) for c in concepts}
    chain = all(a & b in (a, b) for a in concepts for b in concepts)
    single = [m.bit_count() == 1 for m in own]
    intervals = {tuple(range(a, b)) for a in range(len(values)) for b in range(a + 1, len(values) + 1)} | {()}
    lower = [m for m in own if m]
    touching = [set(i for i, m in enumerate(own) if m >> (ctx.n - k) & 1) for k in range(1, ctx.n + 1)]
    halves = _two_chains(touching)
    return {
        "concepts": len(concepts),
        "chain": int(chain),
        "partition": int(all(single) and len(set(own)) == len(own) == ctx.n),
        "intervals": int(extents | {()} == intervals),
        "ranked_halves": int(halves and len(lower) == len(own)),
        "complement": int(ctx.n == 2 and all(single) and len(set(own)) == 2),
    }


def _two_chains(extents: list[set]) -> bool:
    """Do the extents fall into two non-empty chains by inclusion whose values are disjoint?"""
    parts: list[list[set]] = []
    for e in sorted(extents, key=len, reverse=True):
        home = [p for p in parts if e & p[0]]
        if not home:
            parts.append([e])
        elif len(home) == 1 and e <= home[0][-1]:
            home[0].append(e)
        else:
            return False
    return len(parts) == 2


def band_join(df: DataFrame, col: str, bands: DataFrame) -> DataFrame:
    """Each row with the bands (band, low, high) that hold its value, both ends included; a small table of bands is broadcast."""
    from latticework.plans.staging import broadcast_if_small

    return df.join(broadcast_if_small(bands, 10_000), F.col(col).between(F.col("low"), F.col("high")))


class ScaleCatalog:
    """Abstract scales, concrete ones (bound to a column) and schemas, as JSON."""

    def __init__(self) -> None:
        self.abstract: dict[str, Scale] = {}
        self.concrete: dict[str, tuple[str, str]] = {}
        self.schemas: dict[str, dict] = {}

    def add(self, name: str, scale: Scale) -> None:
        self.abstract[name] = scale

    def bind(self, name: str, scale: str, column: str) -> None:
        self.concrete[name] = (scale, column)

    def schema(self, name: str, table: str, scales: list[str]) -> None:
        self.schemas[name] = {"table": table, "scales": scales}

    def context(self, name: str, df: DataFrame, obj: str | Column) -> Context:
        """All scales of a schema side by side; a column may have several, whose attributes then differ in name."""
        predicates: dict[str, Column] = {}
        sources: list[str] = []
        for concrete in self.schemas[name]["scales"]:
            scale, column = self.concrete[concrete]
            for attr, test in self.abstract[scale].predicates(column).items():
                own = attr if attr not in predicates else f"{concrete}: {attr}"
                predicates[own] = test
                sources.append(column)
        return Context.from_predicates(df, obj, predicates, sources)

    def save(self, spark: SparkSession, path: str) -> None:
        body = json.dumps({"abstract": {k: asdict(v) for k, v in self.abstract.items()}, "concrete": self.concrete, "schemas": self.schemas}, sort_keys=True)
        spark.createDataFrame([(body,)], "value string").coalesce(1).write.mode("overwrite").text(path)

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> ScaleCatalog:
        body = json.loads(spark.read.text(path, wholetext=True).first()[0])
        out = cls()
        out.abstract = {k: Scale(**v) for k, v in body["abstract"].items()}
        out.concrete = {k: tuple(v) for k, v in body["concrete"].items()}
        out.schemas = body["schemas"]
        return out
