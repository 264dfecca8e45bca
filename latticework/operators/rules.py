"""Implications and association rules: the plain task, both bases, and derivation from them."""

from __future__ import annotations

from fractions import Fraction

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators.context import Context
from latticework.operators.derive import close_many
from latticework.operators.lectic import kernel
from latticework.plans.planner import containment_join
from latticework.plans.staging import staged


def _ratio(value: float | tuple[int, int]) -> Fraction:
    return Fraction(*value) if isinstance(value, tuple) else Fraction(str(value))


def _finish(ctx: Context, df: DataFrame) -> DataFrame:
    n = float(max(1, ctx.n_objects))
    return df.select("premise", "conclusion", "premise_cnt", "support_cnt", (F.col("support_cnt") / F.lit(n)).alias("support"), (F.col("support_cnt") / F.col("premise_cnt")).alias("confidence"))


def holds(ctx: Context, rules: DataFrame) -> DataFrame:
    """(premise, conclusion, holds): is the conclusion in the premise's closure?"""
    closed = close_many(ctx, rules.select(F.col("premise").alias("mask")))
    return rules.join(closed.select(F.col("mask").alias("premise"), "closure"), "premise").select("premise", "conclusion", bits.contains(F.col("closure"), F.col("conclusion")).alias("holds"))


def holds_by_lattice(concepts: DataFrame, rules: DataFrame) -> DataFrame:
    """The same read off the lattice: the largest concept below all premise labels lies below the conclusion's."""
    nodes = staged(concepts.select(F.col("intent").alias("mask"), F.col("support_cnt").alias("weight")))
    met = containment_join(nodes, rules.select(F.col("premise").alias("mask")).distinct(), bits.MOST_ATTRIBUTES)
    largest = met.groupBy(F.col("mask").alias("premise")).agg(F.min_by("row", bits.size(F.col("row"))).alias("closure"))
    return rules.join(largest, "premise").select("premise", "conclusion", bits.contains(F.col("closure"), F.col("conclusion")).alias("holds"))


def confidence(ctx: Context, rules: DataFrame) -> DataFrame:
    """Support and confidence of given rules; null confidence where the premise never occurs."""
    sets = rules.select(F.col("premise").alias("mask")).unionAll(rules.select(F.col("premise").bitwiseOR(F.col("conclusion")).alias("mask")))
    counts = staged(close_many(ctx, sets).select("mask", "support_cnt"))
    whole = rules.select("premise", "conclusion", F.col("premise").bitwiseOR(F.col("conclusion")).alias("u"))
    out = whole.join(counts.select(F.col("mask").alias("premise"), F.col("support_cnt").alias("premise_cnt")), "premise").join(counts.select(F.col("mask").alias("u"), "support_cnt"), "u")
    n = float(max(1, ctx.n_objects))
    return out.select("premise", "conclusion", "premise_cnt", "support_cnt", (F.col("support_cnt") / F.lit(n)).alias("support"), F.when(F.col("premise_cnt") > 0, F.col("support_cnt") / F.col("premise_cnt")).alias("confidence"))


def all_rules(ctx: Context, itemsets: DataFrame, minconf: float | tuple[int, int]) -> DataFrame:
    """Every rule of disjoint non-empty sides whose union is frequent, over the confidence (compared in integers).

    A smaller premise has at most the confidence of a larger one with the same union, so
    premises shrink one attribute at a time from those that pass: equi-joins on the premise alone,
    whose rows are the rules found and their neighbours.
    """
    least = _ratio(minconf)
    counts = itemsets.select(F.col("mask").alias("premise"), F.col("support_cnt").alias("premise_cnt"))
    found, level = None, itemsets.select(F.col("mask").alias("u"), "support_cnt", F.col("mask").alias("premise"))
    while True:
        smaller = level.select("u", "support_cnt", F.explode(bits.lower_covers(F.col("premise"), ctx.n)).alias("premise")).where("premise <> 0").distinct()
        level = staged(smaller.join(counts, "premise").where(F.col("support_cnt") * least.denominator >= F.col("premise_cnt") * least.numerator).select("u", "support_cnt", "premise", "premise_cnt"))
        if level.isEmpty():
            break
        found = level if found is None else found.unionAll(level)
    if found is None:
        found = level
    return _finish(ctx, found.select("premise", F.col("u").bitwiseXOR(F.col("premise")).alias("conclusion"), "premise_cnt", "support_cnt"))


def exact_rules(rules: DataFrame) -> DataFrame:
    return rules.where("support_cnt = premise_cnt")


def approximate_rules(rules: DataFrame) -> DataFrame:
    return rules.where("support_cnt < premise_cnt")


def neighbour_basis(ctx: Context, edges: DataFrame, minsupp: float | tuple[int, int], minconf: float | tuple[int, int], include_empty_premise: bool = False) -> DataFrame:
    """One approximate rule for each pair of neighbours: upper intent to what the lower adds."""
    least, conf = ctx.threshold(minsupp), _ratio(minconf)
    own = edges.where((F.col("lower_cnt") >= least) & (F.col("lower_cnt") * conf.denominator >= F.col("upper_cnt") * conf.numerator) & (F.col("upper_cnt") > 0))
    if not include_empty_premise:
        own = own.where("upper <> 0")
    return _finish(ctx, own.select(F.col("upper").alias("premise"), F.col("lower").bitwiseXOR(F.col("upper")).alias("conclusion"), F.col("upper_cnt").alias("premise_cnt"), F.col("lower_cnt").alias("support_cnt")))


def close_under(implications: list[tuple[int, int]], mask: int) -> int:
    """The smallest superset that respects all implications (premise, closure)."""
    open_ = list(implications)
    grown = True
    while grown:
        grown, rest = False, []
        for p, c in open_:
            if p & mask == p:
                grown |= c & ~mask != 0
                mask |= c
            else:
                rest.append((p, c))
        open_ = rest
    return mask


def entails(implications: list[tuple[int, int]], premise: int, conclusion: int) -> bool:
    return close_under(implications, premise) & conclusion == conclusion


def stem_basis(ctx: Context, minsupp: float | tuple[int, int] = 0, method: str = "lectic", most: int = 100_000) -> DataFrame:
    """(premise, closure, support_cnt): the pseudo-closed sets with their closures; the least basis of the exact rules.

    ``lectic``: closed and pseudo-closed sets in lectic order, the closure under the rules
    found so far being the step; sequential by nature, so guarded by ``most`` rules.
    ``levelwise``: by size over frames; a size class is tested at once (n up to 16).
    """
    least = max(ctx.threshold(minsupp), 0)
    if method == "lectic":
        own = kernel(ctx)
        rules: list[tuple[int, int]] = []
        out, full, n = [], ctx.full, ctx.n
        a = 0
        while True:
            closed, count = own.close(a)
            if closed != a and count >= least:
                rules.append((a, closed))
                out.append((a, closed, count))
                if len(out) > most:
                    raise ValueError(f"more than {most} rules; raise minsupp or restrict the view")
            if a == full:
                break
            for p in range(n):
                if a >> p & 1:
                    continue
                b = _proper_close(rules, (a >> p + 1 << p + 1) | (1 << p), own, least, full)
                if b >> p + 1 == a >> p + 1:
                    a = b
                    break
        return ctx.spark.createDataFrame(out, "premise long, closure long, support_cnt long")
    from latticework.operators.derive import all_sets

    closed = staged(close_many(ctx, all_sets(ctx, 16)).where((F.col("closure") != F.col("mask")) & (F.col("support_cnt") >= least)).withColumn("k", bits.size(F.col("mask"))))
    found = staged(closed.where("k = 0"))
    for k in range(1, ctx.n):
        level = closed.where(F.col("k") == k)
        below = F.broadcast(found.select(F.col("mask").alias("q"), F.col("closure").alias("qc")))  # guarded by n <= 16
        bad = level.join(below, bits.contains(F.col("mask"), F.col("q")) & ~bits.contains(F.col("mask"), F.col("qc")))
        found = staged(found.unionAll(level.join(bad.select("mask").distinct(), "mask", "left_anti")))
    return found.select(F.col("mask").alias("premise"), "closure", "support_cnt")


def _proper_close(rules: list[tuple[int, int]], mask: int, own, least: int, full: int) -> int:
    """Closure under the premises that lie properly within; infrequent sets count as the full set."""
    while True:
        if least and int(own.weights[(own.masks & mask) == mask].sum()) < least:
            return full
        grown = mask
        for p, c in rules:
            if p & mask == p and p != mask:
                grown |= c
        if grown == mask:
            return mask
        mask = grown


class Exploration:
    """Attribute exploration: accept the next implication or refute it by a counterexample.

    ``oracle``: a context whose rows answer (batch), or a callable (premise, closure)
    that returns None to accept or the mask of a counterexample.
    """

    def __init__(self, ctx: Context, oracle):
        self.ctx, self.accepted, self.asked = ctx, [], 0
        self.masks = {int(m) for m in kernel(ctx).masks}  # of checked size
        self.oracle = oracle if callable(oracle) else self._from(oracle)

    @staticmethod
    def _from(table: Context):
        def answer(premise: int, closure: int) -> int | None:
            row = table.patterns.where(bits.contains(F.col("mask"), F.lit(premise)) & ~bits.contains(F.col("mask"), F.lit(closure))).agg(F.min("mask")).first()
            return row[0]

        return answer

    def _close(self, mask: int) -> int:
        out = self.ctx.full
        for m in self.masks:
            if m & mask == mask:
                out &= m
        return out

    def question(self) -> tuple[int, int] | None:
        """The next implication that the known rows suggest and the accepted ones don't yield."""
        a, n, full = 0, self.ctx.n, self.ctx.full
        while True:
            if (c := self._close(a)) != a and (a, c) not in self.accepted:
                return a, c
            if a == full:
                return None
            for p in range(n):
                if a >> p & 1:
                    continue
                b = (a >> p + 1 << p + 1) | (1 << p)
                while (g := b | int(np.bitwise_or.reduce([c for q, c in self.accepted if q & b == q and q != b] or [0]))) != b:
                    b = g
                if b >> p + 1 == a >> p + 1:
                    a = b
                    break

    def step(self) -> bool:
        asked = self.question()
        if asked is None:
            return False
        self.asked += 1
        refuted = self.oracle(*asked)
        if refuted is None:
            self.accepted.append(asked)
        else:
            self.masks.add(int(refuted))
        return True

    def run(self) -> DataFrame:
        """(premise, closure) of the accepted implications, when no question is left."""
        while self.step():
            pass
        return self.ctx.spark.createDataFrame(self.accepted, "premise long, closure long")


def _chained(start: DataFrame, edges: DataFrame) -> DataFrame:
    """(id, chained): the product of confidences along one chain of cover edges from ``top`` to ``low``."""
    at = staged(start.select("id", F.col("top").alias("here"), "low", F.lit(1.0).alias("chained")))
    done = at.where("here = low")
    at = at.where("here <> low")
    while not at.isEmpty():
        step = at.join(edges, (F.col("upper") == F.col("here")) & bits.contains(F.col("low"), F.col("lower")))
        best = step.groupBy("id", "low").agg(F.min_by(F.struct("lower", (F.col("chained") * F.col("lower_cnt") / F.col("upper_cnt")).alias("c")), "lower").alias("s"))
        at = staged(best.select("id", F.col("s.lower").alias("here"), "low", F.col("s.c").alias("chained")))
        done = done.unionAll(at.where("here = low"))
        at = at.where("here <> low")
    return done.select("id", "chained")


def close_by_rules(implications: DataFrame, sets: DataFrame, n: int) -> DataFrame:
    """(mask, closure) of each set under implications (premise, closure) alone, without any data: all sets grow at once."""
    rules = staged(implications.select(F.col("premise").alias("mask"), F.col("closure").alias("adds")))
    known = staged(sets.select("mask").distinct().withColumn("closure", F.col("mask")))
    while True:
        asked = staged(known.select(F.col("closure").alias("mask")).distinct().withColumn("weight", F.lit(0).cast("long")))
        grown = containment_join(asked, rules, n).groupBy(F.col("row").alias("closure")).agg(F.bit_or("adds").alias("adds"))
        now = staged(known.join(grown, "closure", "left").select("mask", F.col("closure").bitwiseOR(F.coalesce("adds", F.lit(0).cast("long"))).alias("closure"), (~bits.contains(F.col("closure"), F.coalesce("adds", F.lit(0).cast("long")))).alias("moved")))
        known = now.select("mask", "closure")
        if now.where("moved").isEmpty():
            return known


def derive_from_bases(stem: DataFrame, basis: DataFrame, rules: DataFrame, n: int) -> DataFrame:
    """(premise, conclusion, premise_cnt, support_cnt, chained) of any frequent rules, from the two bases and nothing else.

    ``stem``: (premise, closure) of the exact rules; ``basis``: the neighbour basis without a
    confidence limit and with the empty premise. Premise and union are closed under the exact
    rules; the confidence is the product along a chain of basis rules between the two closures.
    """
    edges = staged(basis.select(F.col("premise").alias("upper"), F.col("premise").bitwiseOR(F.col("conclusion")).alias("lower"), F.col("premise_cnt").alias("upper_cnt"), F.col("support_cnt").alias("lower_cnt")))
    own = rules.select("premise", "conclusion", F.col("premise").bitwiseOR(F.col("conclusion")).alias("u")).withColumn("id", F.xxhash64("premise", "conclusion"))
    closed = close_by_rules(stem, own.select(F.col("premise").alias("mask")).unionAll(own.select("u")), n)
    known = staged(edges.select(F.col("upper").alias("node"), F.col("upper_cnt").alias("cnt")).unionAll(edges.select("lower", "lower_cnt")).distinct())
    start = own.join(closed.select(F.col("mask").alias("premise"), F.col("closure").alias("top")), "premise").join(closed.select(F.col("mask").alias("u"), F.col("closure").alias("low")), "u")
    start = staged(start.join(known.select(F.col("node").alias("top"), F.col("cnt").alias("premise_cnt")), "top").join(known.select(F.col("node").alias("low"), F.col("cnt").alias("support_cnt")), "low"))
    return start.join(_chained(start, edges), "id").select("premise", "conclusion", "premise_cnt", "support_cnt", "chained")


def spare_rules(edges: DataFrame) -> DataFrame:
    """(upper, lower) of basis rules that others yield by chaining; none in a neighbour basis, which is minimal.

    A rule is spare if some other path of rules leads from its premise to its union:
    the ends that a rule's first other step reaches grow until they stand still.
    """
    own = staged(edges.select("upper", "lower").distinct())
    reach = staged(own.join(own.select(F.col("upper").alias("by"), F.col("lower").alias("then")), F.col("lower") == F.col("by")).select("upper", F.col("then").alias("lower")).distinct())
    while True:
        longer = reach.join(own.select(F.col("upper").alias("by"), F.col("lower").alias("then")), F.col("lower") == F.col("by")).select("upper", F.col("then").alias("lower"))
        more = staged(longer.join(reach, ["upper", "lower"], "left_anti").distinct())
        if more.isEmpty():
            return own.join(reach, ["upper", "lower"], "left_semi")
        reach = staged(reach.unionAll(more))


def spare_implications(implications: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """The implications (premise, closure) that the others entail; none in a stem basis."""
    return [x for i, x in enumerate(implications) if entails(implications[:i] + implications[i + 1 :], *x)]


def equivalent(one: list[tuple[int, int]], other: list[tuple[int, int]]) -> bool:
    """Does each list of implications entail the other?"""
    return all(entails(other, *x) for x in one) and all(entails(one, *x) for x in other)


def derive_rule(ctx: Context, edges: DataFrame, rules: DataFrame, concepts: DataFrame) -> DataFrame:
    """(premise, conclusion, premise_cnt, support_cnt, chained, direct) from the closed premise and union alone.

    ``chained`` multiplies the confidences along one chain of cover edges from the
    closed premise to the closed union; ``direct`` is the ratio of the two supports.
    """
    own = rules.select("premise", "conclusion", F.col("premise").bitwiseOR(F.col("conclusion")).alias("u")).withColumn("id", F.xxhash64("premise", "conclusion"))
    nodes = staged(concepts.select(F.col("intent").alias("mask"), F.col("support_cnt").alias("weight")))
    met = containment_join(nodes, own.select(F.col("premise").alias("mask")).unionAll(own.select("u")).distinct(), ctx.n)
    least = staged(met.groupBy("mask").agg(F.min_by("row", bits.size(F.col("row"))).alias("node"), F.max("weight").alias("cnt")))
    closed = lambda col, name: least.select(F.col("mask").alias(col), F.col("node").alias(name), F.col("cnt").alias(f"{name}_cnt"))
    start = staged(own.join(closed("premise", "top"), "premise").join(closed("u", "low"), "u"))
    out = start.join(_chained(start, edges), "id")
    return out.select("premise", "conclusion", F.col("top_cnt").alias("premise_cnt"), F.col("low_cnt").alias("support_cnt"), "chained", (F.col("low_cnt") / F.col("top_cnt")).alias("direct"))


LAWS = [
    "premise items may leave the conclusion",
    "closed sides keep support and confidence",
    "a set implies itself with confidence one",
    "confidences multiply along chains of intents",
    "support depends on the union alone",
]


def check_rule_laws(ctx: Context, rules: DataFrame, edges: DataFrame | None = None, counts: DataFrame | None = None) -> DataFrame:
    """(law, violations) of the five derivation laws over given rules, and over chains of two cover edges.

    ``counts``: (mask, support_cnt) to check instead of the context's own supports, so that
    wrong supports show.
    """
    sides = rules.select(F.col("premise").alias("x"), F.col("conclusion").alias("y")).distinct()
    sets = sides.select(F.col("x").alias("mask")).unionAll(sides.select("y"))
    closed = staged(close_many(ctx, sets).select("mask", "closure"))
    one = sides.join(closed.select(F.col("mask").alias("x"), F.col("closure").alias("xc")), "x").join(closed.select(F.col("mask").alias("y"), F.col("closure").alias("yc")), "y")
    one = staged(one.select("x", "y", "xc", "yc", bits.minus(F.col("y"), F.col("x")).alias("lean"), F.col("x").bitwiseOR(F.col("y")).alias("u"), F.col("xc").bitwiseOR(F.col("yc")).alias("uc")))
    if counts is None:
        asked = one.select(F.explode(F.array("x", "xc", "u", "uc", F.col("x").bitwiseOR(F.col("lean")))).alias("mask"))
        counts = staged(close_many(ctx, asked).select("mask", "support_cnt"))
    cnt = lambda col: counts.select(F.col("mask").alias(col), F.col("support_cnt").alias(f"{col}_cnt"))
    own = one.withColumn("xl", F.col("x").bitwiseOR(F.col("lean")))
    for col in ("x", "xc", "u", "uc", "xl"):
        own = own.join(cnt(col), col, "left")
    own = staged(own)
    edges = cover_edges_of(ctx) if edges is None else edges
    a, b = edges.where("upper_cnt > 0").alias("a"), edges.where("upper_cnt > 0").alias("b")
    two = a.join(b, F.col("a.lower") == F.col("b.upper")).join(cnt("x").alias("p"), F.col("p.x") == F.col("a.upper"), "left").join(cnt("u").alias("q"), F.col("q.u") == F.col("b.lower"), "left")
    whole = F.coalesce(F.col("q.u_cnt"), F.col("b.lower_cnt")) / F.coalesce(F.col("p.x_cnt"), F.col("a.upper_cnt"))
    product = (F.col("a.lower_cnt") / F.col("a.upper_cnt")) * (F.col("b.lower_cnt") / F.col("b.upper_cnt"))
    broken = [
        own.where(F.col("xl_cnt") != F.col("u_cnt")),
        own.where((F.col("x_cnt") != F.col("xc_cnt")) | (F.col("u_cnt") != F.col("uc_cnt"))),
        confidence(ctx, one.select(F.col("x").alias("premise"), F.col("x").alias("conclusion")).distinct()).where("premise_cnt > 0 and confidence <> 1"),
        two.where(F.abs(whole - product) > 1e-9),
        rules.select(F.col("premise").bitwiseOR(F.col("conclusion")).alias("u"), F.col("support_cnt").alias("told")).join(cnt("u"), "u").where(F.col("told") != F.col("u_cnt")),
    ]
    parts = [df.agg(F.count(F.lit(1)).alias("violations")).select(F.lit(law).alias("law"), "violations") for law, df in zip(LAWS, broken, strict=True)]
    out = parts[0]
    for p in parts[1:]:
        out = out.unionAll(p)
    return out


def cover_edges_of(ctx: Context) -> DataFrame:
    from latticework.operators.concepts import intersection_fixpoint
    from latticework.operators.lattice import cover_edges

    return staged(cover_edges(ctx, staged(intersection_fixpoint(ctx))))


def rule_diagram(ctx: Context, concepts: DataFrame, edges: DataFrame) -> DataFrame:
    """(kind, upper, lower, confidence): exact rules within nodes (keys to closures), approximate ones on edges."""
    from latticework.operators.keysets import mine_keys

    inside = mine_keys(ctx).keys.where("mask <> closure and support_cnt > 0").join(concepts.select(F.col("intent").alias("closure")), "closure", "left_semi")
    exact = inside.select(F.lit("exact").alias("kind"), F.col("mask").alias("upper"), F.col("closure").alias("lower"), F.lit(1.0).alias("confidence"))
    return exact.unionAll(edges.where("upper_cnt > 0").select(F.lit("approximate"), "upper", "lower", F.col("lower_cnt") / F.col("upper_cnt")))


def top_rules(rules: DataFrame, k: int) -> DataFrame:
    """The k rules of the highest confidence, then support."""
    return rules.orderBy(F.desc("confidence"), F.desc("support_cnt"), "premise", "conclusion").limit(k)
