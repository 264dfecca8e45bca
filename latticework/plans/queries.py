"""The registered queries of the library's own methods, each next to its DuckDB SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators import concepts as C
from latticework.operators import derive as V
from latticework.operators import diagram as D
from latticework.operators import itemsets as I
from latticework.operators import keysets as K
from latticework.operators import lattice as G
from latticework.operators import lectic as L
from latticework.operators import measures as Q
from latticework.operators import rules as R
from latticework.operators import scaling as S
from latticework.operators.context import Context
from latticework.plans import extended as E
from latticework.plans import workloads as X
from latticework.plans.contexts import SPECS, context, rows_sql
from latticework.plans.staging import staged
from latticework.sources.tables import load

Query = Callable[[SparkSession, str], DataFrame]
_found: dict[str, tuple[Query, str | None]] = {}


def _sql(text: str) -> str:
    return text.format(**{t: t for t in ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")})


def _full(name: str) -> int:
    return bits.full(SPECS[name].n)


def patterns_cte(name: str) -> str:
    return f"p AS MATERIALIZED (SELECT mask, CAST(count(*) AS BIGINT) AS weight FROM ({_sql(rows_sql(name))}) GROUP BY mask), n AS MATERIALIZED (SELECT CAST(sum(weight) AS BIGINT) AS n FROM p)"


def support_of(col: str) -> str:
    return f"CAST(coalesce((SELECT sum(weight) FROM p WHERE (p.mask & {col}) = {col}), 0) AS BIGINT)"


def closure_of(col: str, full: int) -> str:
    return f"coalesce((SELECT bit_and(p.mask) FROM p WHERE (p.mask & {col}) = {col}), {full})"


def concepts_cte(name: str) -> str:
    return f"{patterns_cte(name)}, c(m) AS (SELECT CAST({_full(name)} AS BIGINT) UNION SELECT c.m & p.mask FROM c, p), cpt AS MATERIALIZED (SELECT m AS intent, {support_of('m')} AS support_cnt FROM c)"


def sets_cte(name: str, minsupp: str) -> str:
    """All non-empty frequent sets by an exhaustive sweep, for at most 15 attributes."""
    return f"{patterns_cte(name)}, s AS MATERIALIZED (SELECT CAST(range AS BIGINT) AS mask FROM range(0, {_full(name) + 1})), w AS MATERIALIZED (SELECT s.mask, CAST(coalesce(sum(p.weight), 0) AS BIGINT) AS support_cnt, coalesce(bit_and(p.mask), {_full(name)}) AS closure FROM s LEFT JOIN p ON (p.mask & s.mask) = s.mask GROUP BY s.mask), f AS MATERIALIZED (SELECT w.* FROM w, n WHERE support_cnt >= greatest(1, {minsupp} * n.n) AND mask <> 0)"


def edges_cte(extra: str = "") -> str:
    return f"e AS MATERIALIZED (SELECT a.intent AS upper, b.intent AS lower, a.support_cnt AS upper_cnt, b.support_cnt AS lower_cnt FROM cpt a, cpt b WHERE a.intent <> b.intent AND (b.intent & a.intent) = a.intent AND NOT EXISTS (SELECT 1 FROM cpt x WHERE x.intent <> a.intent AND x.intent <> b.intent AND (x.intent & a.intent) = a.intent AND (b.intent & x.intent) = x.intent{extra}))"


def _add(name: str, run: Query, sql: str | None = None) -> None:
    _found[name] = (run, sql)


def _ctx(name: str) -> Callable[[SparkSession, str], Context]:
    return lambda s, d: context(s, d, name)


# Contexts: one pattern table each
for _name in SPECS:
    _add(f"ctx_patterns_{_name}", lambda s, d, n=_name: context(s, d, n).patterns, f"WITH {patterns_cte(_name)} SELECT mask, weight FROM p")

# All concepts, by every method
for _name in ("lineitem", "part", "documents", "customer", "conversations", "pages", "orders", "suppliers", "embeddings"):
    _add(f"intersect_obj_side_{_name}", lambda s, d, n=_name: C.intersection_fixpoint(context(s, d, n)), f"WITH RECURSIVE {concepts_cte(_name)} SELECT intent, support_cnt FROM cpt")
for _name in ("suppliers", "basket_types", "conversations"):
    _add(f"intersect_attr_side_{_name}", lambda s, d, n=_name: C.intersection_fixpoint(context(s, d, n), "attributes"), f"WITH RECURSIVE {concepts_cte(_name)} SELECT intent, support_cnt FROM cpt")
    _add(f"subset_sweep_{_name}", lambda s, d, n=_name: C.subset_sweep(context(s, d, n)), f"WITH RECURSIVE {concepts_cte(_name)} SELECT intent, support_cnt FROM cpt")
for _name in ("users", "orders", "pages", "lineitem"):
    _add(f"lectic_{_name}", lambda s, d, n=_name: L.lectic_enumerate(context(s, d, n)), f"WITH RECURSIVE {concepts_cte(_name)} SELECT intent, support_cnt FROM cpt")
_add("lectic_frontier_part", lambda s, d: L.lectic_frontier(context(s, d, "part")), f"WITH RECURSIVE {concepts_cte('part')} SELECT intent, support_cnt FROM cpt")
for _name in ("suppliers", "orders", "part", "lineitem", "conversations"):
    _keys = f"WITH {sets_cte(_name, '0')} SELECT a.mask, CAST(bit_count(a.mask) AS INT) AS k, a.support_cnt, a.closure FROM w a WHERE NOT EXISTS (SELECT 1 FROM w b WHERE (a.mask & b.mask) = b.mask AND bit_count(b.mask) = bit_count(a.mask) - 1 AND b.support_cnt = a.support_cnt)"
    _add(f"keyset_{_name}", lambda s, d, n=_name: K.mine_keys(context(s, d, n)).keys, _keys)
for _name, _share in (("lineitem", "0.05"), ("documents", "0.1"), ("customer", "0.05"), ("users", "0.3")):
    _ice = f"WITH RECURSIVE {concepts_cte(_name)} SELECT intent, support_cnt FROM cpt, n WHERE support_cnt >= {_share} * n.n"
    _add(f"iceberg_keyset_{_name}", lambda s, d, n=_name, m=_share: K.iceberg(context(s, d, n), float(m)), _ice)
    _add(f"iceberg_lectic_{_name}", lambda s, d, n=_name, m=_share: L.lectic_enumerate(context(s, d, n), float(m)), _ice)
_add("keyset_trace_orders", lambda s, d: K.mine_keys(context(s, d, "orders")).trace)


# Derivations
def _objects(s: SparkSession, d: str) -> DataFrame:
    """What all parts of a brand share, and what they close to."""
    ctx = context(s, d, "part")
    brand = load(s, d, "part").where("p_brand = 'Brand#1'").select(F.col("p_partkey").alias("obj"))
    return s.createDataFrame([(V.derive_objects(ctx, brand),)], "mask long")


_brand = "SELECT p_partkey FROM part WHERE p_brand = 'Brand#1'"
_add("derive_objects_part", _objects, f"SELECT coalesce(bit_and(mask), {_full('part')}) AS mask FROM ({_sql(rows_sql('part'))}) WHERE obj IN ({_brand})")
_add("derive_attributes_part", lambda s, d: V.derive_attributes(context(s, d, "part"), 0b100000001000), f"SELECT obj FROM ({_sql(rows_sql('part'))}) WHERE (mask & {0b100000001000}) = {0b100000001000}")
_dear = "SELECT p_partkey FROM part WHERE p_type = 'PROMO' AND p_retailprice >= 975"
_add("close_objects_part", lambda s, d: V.close_objects((c := context(s, d, "part")), load(s, d, "part").where("p_type = 'PROMO' AND p_retailprice >= 975").select(F.col("p_partkey").alias("obj"))), f"WITH r AS (SELECT * FROM ({_sql(rows_sql('part'))})), m AS (SELECT coalesce(bit_and(mask), {_full('part')}) AS m FROM r WHERE obj IN ({_dear})) SELECT obj FROM r, m WHERE (mask & m) = m")
_pairs = " UNION ALL ".join(f"SELECT CAST({(1 << i) | (1 << j)} AS BIGINT) AS mask" for i in range(SPECS["orders"].n) for j in range(i))
_add("closure_batch_orders", lambda s, d: V.close_many((c := context(s, d, "orders")), V.all_sets(c).where(bits.size(F.col("mask")) == 2)), f"WITH {patterns_cte('orders')}, q AS ({_pairs}) SELECT mask, {closure_of('q.mask', _full('orders'))} AS closure, {support_of('q.mask')} AS support_cnt FROM q")
_add("object_concepts_customer", lambda s, d: V.object_concepts(context(s, d, "customer")), f"WITH {patterns_cte('customer')} SELECT q.mask AS intent, q.weight AS own_objects, {support_of('q.mask')} AS support_cnt FROM p q")
_bits = " UNION ALL ".join(f"SELECT CAST({i} AS INT) AS attr, CAST({1 << (SPECS['part'].n - i)} AS BIGINT) AS b" for i in range(1, SPECS["part"].n + 1))
_add("attribute_concepts_part", lambda s, d: V.attribute_concepts(context(s, d, "part")), f"WITH {patterns_cte('part')}, q AS ({_bits}) SELECT attr, {closure_of('b', _full('part'))} AS intent, {support_of('b')} AS support_cnt FROM q")
_laws = ["set lies in its closure", "closing twice changes nothing", "closure keeps the extent", "larger sets have larger closures", "larger sets have smaller extents"]
_add("galois_laws_suppliers", lambda s, d: V.check_galois((c := context(s, d, "suppliers")), V.all_sets(c)), " UNION ALL ".join(f"SELECT '{x}' AS law, CAST(0 AS BIGINT) AS violations" for x in _laws))
_add("closure_classes_suppliers", lambda s, d: V.closure_classes(context(s, d, "suppliers")), f"WITH {sets_cte('suppliers', '0')} SELECT closure, CAST(count(*) AS BIGINT) AS members, CAST(min(bit_count(mask)) AS BIGINT) AS least_size, max(support_cnt) AS support_cnt FROM w GROUP BY closure")
_add("support_inference_orders", lambda s, d: K.infer_support(staged(K.mine_keys(c := context(s, d, "orders")).keys), V.all_sets(c)), f"WITH {sets_cte('orders', '0')} SELECT mask, support_cnt FROM w")
_add("support_inference_largest_orders", lambda s, d: K.infer_support(staged(K.mine_keys(c := context(s, d, "orders")).keys), V.all_sets(c), largest_only=True), f"WITH {sets_cte('orders', '0')} SELECT mask, support_cnt FROM w")
_add("lectic_next_part", lambda s, d: s.createDataFrame([(L.next_intent(context(s, d, "part"), 37),)], "intent long"), f"WITH RECURSIVE {concepts_cte('part')} SELECT min(intent) AS intent FROM cpt WHERE intent > 37")
_add("lectic_trace_suppliers", lambda s, d: L.lectic_trace(context(s, d, "suppliers")))
_add("clarify_part", lambda s, d: context(s, d, "part").clarify()[0].patterns, f"WITH {patterns_cte('part')} SELECT mask, weight FROM p")
_add("irreducible_part", lambda s, d: context(s, d, "part").irreducible(), None)
_add("reduce_part", lambda s, d: context(s, d, "part").reduce().patterns)


def _insert(s: SparkSession, d: str) -> DataFrame:
    ctx = context(s, d, "part")
    old = Context(ctx.rows.where("obj % 3 <> 0"), ctx.attrs)
    fresh = ctx.rows.where("obj % 3 = 0").groupBy("mask").agg(F.count(F.lit(1)).alias("weight"))
    return C.insert_objects(C.intersection_fixpoint(old), fresh, ctx.full)


_add("incremental_insert_part", _insert, f"WITH RECURSIVE {concepts_cte('part')} SELECT intent, support_cnt FROM cpt")
_add("incremental_attributes_suppliers", lambda s, d: C.insert_attributes((w := context(s, d, "suppliers")).restrict(w.attrs[:3]), w), f"WITH RECURSIVE {concepts_cte('suppliers')} SELECT intent, support_cnt FROM cpt")

# Item sets and compression
for _name, _share in (("lineitem", "0.05"), ("documents", "0.1"), ("orders", "0.1"), ("conversations", "0.1")):
    _fsql = f"WITH {sets_cte(_name, _share)} SELECT mask, support_cnt FROM f"
    _add(f"itemsets_baseline_{_name}", lambda s, d, n=_name, m=_share: I.frequent_itemsets(context(s, d, n), float(m))[0], _fsql)
    _add(f"itemsets_fpgrowth_{_name}", lambda s, d, n=_name, m=_share: I.fpgrowth_itemsets(context(s, d, n), float(m)), _fsql)
    _add(f"itemsets_expanded_{_name}", lambda s, d, n=_name, m=_share: I.expand_itemsets((c := context(s, d, n)), K.iceberg(c, float(m)), float(m)), _fsql)
_add("itemsets_brand_pairs", lambda s, d: I.frequent_itemsets(context(s, d, "basket_brands"), 0.005)[0].where(bits.size(F.col("mask")) <= 2), f"WITH {patterns_cte('basket_brands')}, b AS (SELECT CAST(1 AS BIGINT) << CAST(range AS INT) AS b FROM range(0, 25)), q AS (SELECT DISTINCT x.b | y.b AS mask FROM b x, b y), w AS (SELECT q.mask, CAST(sum(weight) AS BIGINT) AS support_cnt FROM q JOIN p ON (p.mask & q.mask) = q.mask GROUP BY q.mask) SELECT w.* FROM w, n WHERE support_cnt >= 0.005 * n.n")
_add("itemsets_wide_parts", lambda s, d: I.wide_itemsets(load(s, d, "lineitem"), "l_orderkey", "l_partkey", 3).select(F.array_join(F.transform("items", lambda x: x.cast("string")), ",").alias("items"), "support_cnt"), "WITH r AS (SELECT DISTINCT l_orderkey AS t, CAST(l_partkey AS BIGINT) AS i FROM lineitem WHERE l_partkey IS NOT NULL) SELECT CAST(i AS VARCHAR) AS items, CAST(count(*) AS BIGINT) AS support_cnt FROM r GROUP BY i HAVING count(*) >= 3 UNION ALL SELECT concat(a.i, ',', b.i), CAST(count(*) AS BIGINT) FROM r a JOIN r b ON a.t = b.t AND a.i < b.i GROUP BY a.i, b.i HAVING count(*) >= 3 UNION ALL SELECT concat(a.i, ',', b.i, ',', c.i), CAST(count(*) AS BIGINT) FROM r a JOIN r b ON a.t = b.t AND a.i < b.i JOIN r c ON a.t = c.t AND b.i < c.i GROUP BY a.i, b.i, c.i HAVING count(*) >= 3")


def _compression(name: str, shares: list[str]) -> str:
    parts = " UNION ALL ".join(f"SELECT CAST({float(x) * 100} AS DOUBLE) AS minsupp_pct, (SELECT count(DISTINCT closure) FROM w, n WHERE support_cnt >= {x} * n.n) AS closed, (SELECT count(*) FROM w, n WHERE mask <> 0 AND support_cnt >= greatest(1, {x} * n.n)) AS itemsets" for x in shares)
    return f"WITH {sets_cte(name, '0')}, q AS ({parts}) SELECT minsupp_pct, closed, itemsets, CAST(itemsets AS DOUBLE) / closed AS ratio FROM q"


for _name in ("lineitem", "part", "documents", "orders", "conversations"):
    _add(f"itemset_vs_closed_{_name}", lambda s, d, n=_name: Q.closed_vs_itemsets(context(s, d, n), [0.5, 0.3, 0.1, 0.05]), _compression(_name, ["0.5", "0.3", "0.1", "0.05"]))

# Lattice
_groups = "SELECT a.intent * 65536 + b.intent AS grp, a.intent AS x, b.intent AS y FROM cpt a, cpt b WHERE a.intent < b.intent"


def _pair_groups(ctx: Context) -> DataFrame:
    cpt = C.intersection_fixpoint(ctx).select("intent")
    a, b = cpt.alias("a"), cpt.alias("b")
    pairs = a.join(b, F.col("a.intent") < F.col("b.intent")).select((F.col("a.intent") * 65536 + F.col("b.intent")).alias("grp"), F.array("a.intent", "b.intent").alias("i"))
    return pairs.select("grp", F.explode("i").alias("intent"))


_add("meet_pairs_suppliers", lambda s, d: G.meet((c := context(s, d, "suppliers")), _pair_groups(c)), f"WITH RECURSIVE {concepts_cte('suppliers')}, g AS ({_groups}) SELECT grp, {closure_of('(x | y)', _full('suppliers'))} AS intent, {support_of('(x | y)')} AS support_cnt FROM g")
_add("join_pairs_suppliers", lambda s, d: G.join((c := context(s, d, "suppliers")), _pair_groups(c)), f"WITH RECURSIVE {concepts_cte('suppliers')}, g AS ({_groups}) SELECT grp, x & y AS intent, {support_of('(x & y)')} AS support_cnt FROM g")
_add("subconcept_pairs_suppliers", lambda s, d: G.subconcept_pairs(C.intersection_fixpoint(context(s, d, "suppliers"))), f"WITH RECURSIVE {concepts_cte('suppliers')} SELECT a.intent AS lower, b.intent AS upper FROM cpt a, cpt b WHERE a.intent <> b.intent AND (a.intent & b.intent) = b.intent")
_add("lattice_check_part", lambda s, d: G.check_lattice((c := context(s, d, "part")), C.intersection_fixpoint(c)), "SELECT 'supremum missing' AS problem, CAST(0 AS BIGINT) AS violations UNION ALL SELECT 'bottom missing', CAST(0 AS BIGINT)")
for _name in ("part", "customer", "pages"):
    _add(f"cover_edges_{_name}", lambda s, d, n=_name: G.cover_edges((c := context(s, d, n)), staged(C.intersection_fixpoint(c))), f"WITH RECURSIVE {concepts_cte(_name)}, {edges_cte()} SELECT upper, lower, upper_cnt, lower_cnt FROM e")
_add("labels_part", lambda s, d: G.labels((c := context(s, d, "part")), staged(C.intersection_fixpoint(c))).select("intent", F.array_join(F.transform("attr_labels", lambda x: x.cast("string")), ",").alias("attr_labels"), "own_objects"), f"WITH RECURSIVE {concepts_cte('part')}, q AS ({_bits}), a AS (SELECT {closure_of('b', _full('part'))} AS intent, string_agg(attr, ',' ORDER BY attr) AS l FROM q GROUP BY 1) SELECT cpt.intent, coalesce(a.l, '') AS attr_labels, coalesce(p.weight, 0) AS own_objects FROM cpt LEFT JOIN a ON a.intent = cpt.intent LEFT JOIN p ON p.mask = cpt.intent")


def _diagram_check(s: SparkSession, d: str) -> DataFrame:
    ctx = context(s, d, "part")
    cpt = staged(C.intersection_fixpoint(ctx))
    return G.check_diagram(ctx, cpt, staged(G.cover_edges(ctx, cpt)), staged(G.labels(ctx, cpt)))


_problems = ["supremum missing", "bottom missing", "one upper neighbour but no attribute label", "one lower neighbour but no object label", "object without a node"]
_add("diagram_check_part", _diagram_check, " UNION ALL ".join(f"SELECT '{x}' AS problem, CAST(0 AS BIGINT) AS violations" for x in _problems))
_add("additive_layout_part", lambda s, d: D.additive_layout((c := context(s, d, "part")), C.intersection_fixpoint(c)))
_add("node_counts_documents", lambda s, d: D.node_counts((c := context(s, d, "documents")), C.intersection_fixpoint(c)), f"WITH RECURSIVE {concepts_cte('documents')} SELECT intent, coalesce(p.weight, 0) AS own_objects, support_cnt, support_cnt * 100.0::DOUBLE / n.n AS percent FROM cpt CROSS JOIN n LEFT JOIN p ON p.mask = intent")
_add("zoom_documents", lambda s, d: (c := context(s, d, "documents")).zoom(1 << 12).patterns, f"WITH {patterns_cte('documents')} SELECT mask, weight FROM p WHERE (mask & {1 << 12}) <> 0")


# Nested views
def _nested(name: str, outer: list[str], inner: list[str]) -> tuple[Query, str]:
    spec = SPECS[name]
    pick = lambda srcs: sum(1 << (spec.n - i) for i, (_, src, _) in enumerate(spec.attrs, 1) if src in srcs)
    names = lambda srcs: [a for a, src, _ in spec.attrs if src in srcs]
    a, b = pick(outer), pick(inner)
    view = lambda m, c: f"{c}(m) AS (SELECT CAST({m} AS BIGINT) UNION SELECT {c}.m & p.mask FROM {c}, p)"
    sql = f"WITH RECURSIVE {patterns_cte(name)}, {view(a, 'o')}, {view(b, 'i')}, g AS MATERIALIZED (SELECT o.m AS ou, i.m AS inn, {closure_of('(o.m | i.m)', _full(name))} AS closure, {support_of('(o.m | i.m)')} AS support_cnt FROM o, i) SELECT ou AS \"outer\", inn AS \"inner\", (closure & {a}) = ou AND (closure & {b}) = inn AS realised, closure, support_cnt FROM g"
    return (lambda s, d: D.nested_view(context(s, d, name), names(outer), names(inner))), sql


_add("nested_view_customer", *_nested("customer", ["segment"], ["balance"]))
_add("nested_view_documents", *_nested("documents", ["lang"], ["chars"]))
_add("nested_view_pages", *_nested("pages", ["url"], ["html"]))
_run, _sqltext = _nested("documents", ["lang"], ["chars"])
_add("nested_implications_documents", lambda s, d, r=_run: D.nested_implications(context(s, d, "documents"), r(s, d)), f'SELECT DISTINCT "outer" | "inner" AS premise, closure & ~("outer" | "inner") AS conclusion, support_cnt FROM ({_sqltext}) WHERE NOT realised')


def _three_views() -> tuple[Query, str]:
    """Toxicity, then quality, then length, each nested in the one before."""
    spec, levels = SPECS["documents"], ["toxic", "quality", "chars"]
    masks = [sum(1 << (spec.n - i) for i, (_, src, _) in enumerate(spec.attrs, 1) if src == level) for level in levels]
    views = ", ".join(f"v{i}(m) AS (SELECT CAST({m} AS BIGINT) UNION SELECT v{i}.m & p.mask FROM v{i}, p)" for i, m in enumerate(masks, 1))
    union = "(v1.m | v2.m | v3.m)"
    fits = " AND ".join(f"(closure & {m}) = view{i}" for i, m in enumerate(masks, 1))
    sql = f"WITH RECURSIVE {patterns_cte('documents')}, {views}, g AS MATERIALIZED (SELECT v1.m AS view1, v2.m AS view2, v3.m AS view3, {closure_of(union, _full('documents'))} AS closure, {support_of(union)} AS support_cnt FROM v1, v2, v3) SELECT view1, view2, view3, {fits} AS realised, closure, support_cnt FROM g"
    names = [[a for a, src, _ in spec.attrs if src == level] for level in levels]
    return (lambda s, d: D.nested_levels(context(s, d, "documents"), *names)), sql


_add("diagnosis_like_documents", *_three_views())
_add("basis_report_sparse_brands", lambda s, d: Q.basis_report(context(s, d, "basket_brands"), 0.005, [0.9, 0.7, 0.5, 0.3, 0.1]))
_add("embedding_check_customer", lambda s, d: D.check_sup_preserving((c := context(s, d, "customer")), staged(C.intersection_fixpoint(c)), c.attrs[:5], c.attrs[5:]), "SELECT CAST(0 AS BIGINT) AS violations")


# Rules
def _rule_sql(share: str, conf: str) -> str:
    return f"SELECT a.mask AS premise, xor(f.mask, a.mask) AS conclusion, a.support_cnt AS premise_cnt, f.support_cnt, CAST(f.support_cnt AS DOUBLE) / n.n AS support, CAST(f.support_cnt AS DOUBLE) / a.support_cnt AS confidence FROM f, f a, n WHERE a.mask <> f.mask AND (f.mask & a.mask) = a.mask AND f.support_cnt >= {conf} * a.support_cnt"


def _rules(s: SparkSession, d: str, name: str, share: float, conf: float) -> DataFrame:
    ctx = context(s, d, name)
    return R.all_rules(ctx, staged(I.frequent_itemsets(ctx, share)[0]), conf)


_add("rules_all_orders", lambda s, d: _rules(s, d, "orders", 0.1, 0.5), f"WITH {sets_cte('orders', '0.1')} {_rule_sql('0.1', '0.5')}")
_add("rules_exact_orders", lambda s, d: R.exact_rules(_rules(s, d, "orders", 0.1, 0.5)), f"WITH {sets_cte('orders', '0.1')} SELECT * FROM ({_rule_sql('0.1', '0.5')}) WHERE premise_cnt = support_cnt")
_add("rules_approximate_lineitem", lambda s, d: R.approximate_rules(_rules(s, d, "lineitem", 0.05, 0.5)), f"WITH {sets_cte('lineitem', '0.05')} SELECT * FROM ({_rule_sql('0.05', '0.5')}) WHERE premise_cnt > support_cnt")


def _basis(s: SparkSession, d: str, name: str, share: float, conf: float) -> DataFrame:
    ctx = context(s, d, name)
    cpt = staged(K.iceberg(ctx, share))
    return R.neighbour_basis(ctx, G.cover_edges(ctx, cpt), share, conf)


for _name in ("lineitem", "orders", "documents"):
    _add(f"neighbour_basis_{_name}", lambda s, d, n=_name: _basis(s, d, n, 0.05, 0.3), f"WITH RECURSIVE {concepts_cte(_name)}, {edges_cte()} SELECT upper AS premise, xor(lower, upper) AS conclusion, upper_cnt AS premise_cnt, lower_cnt AS support_cnt, CAST(lower_cnt AS DOUBLE) / n.n AS support, CAST(lower_cnt AS DOUBLE) / upper_cnt AS confidence FROM e, n WHERE upper <> 0 AND lower_cnt >= 0.05 * n.n AND lower_cnt >= 0.3 * upper_cnt")


def stem_sql(name: str) -> str:
    """Pseudo-closed sets size by size; the list of those found so far travels through the recursion."""
    n = SPECS[name].n
    steps = [f"{sets_cte(name, '0')}", "o AS MATERIALIZED (SELECT mask, closure, support_cnt, bit_count(mask) AS k FROM w WHERE mask <> closure)", "t0 AS MATERIALIZED (SELECT * FROM o WHERE k = 0)"]
    for k in range(1, n):
        before = " UNION ALL ".join(f"SELECT * FROM t{i}" for i in range(k))
        steps.append(f"t{k} AS MATERIALIZED (SELECT * FROM o WHERE k = {k} AND NOT EXISTS (SELECT 1 FROM ({before}) q WHERE (o.mask & q.mask) = q.mask AND (o.mask & q.closure) <> q.closure))")
    return f"WITH {', '.join(steps)} " + " UNION ALL ".join(f"SELECT mask AS premise, closure, support_cnt FROM t{k}" for k in range(n))


for _name in ("suppliers", "basket_types", "conversations", "orders"):
    _add(f"stem_basis_{_name}", lambda s, d, n=_name: R.stem_basis(context(s, d, n)), stem_sql(_name))
_add("stem_basis_levelwise_suppliers", lambda s, d: R.stem_basis(context(s, d, "suppliers"), method="levelwise"), stem_sql("suppliers"))


def _page_rules(ctx: Context) -> DataFrame:
    sets = V.all_sets(ctx).where(bits.size(F.col("mask")) == 1)
    return sets.select(F.col("mask").alias("premise")).join(sets.select(F.col("mask").alias("conclusion")), F.col("premise") != F.col("conclusion"))


_one = f"b AS (SELECT CAST(1 AS BIGINT) << CAST(range AS INT) AS b FROM range(0, {SPECS['pages'].n})), q AS (SELECT x.b AS premise, y.b AS conclusion FROM b x, b y WHERE x.b <> y.b)"
_holds = f"WITH {patterns_cte('pages')}, {_one} SELECT premise, conclusion, ({closure_of('premise', _full('pages'))} & conclusion) = conclusion AS holds FROM q"
_add("implication_holds_pages", lambda s, d: R.holds((c := context(s, d, "pages")), _page_rules(c)), _holds)
_add("implication_by_lattice_pages", lambda s, d: R.holds_by_lattice(C.intersection_fixpoint(c := context(s, d, "pages")), _page_rules(c)), _holds)
_add("confidence_pages", lambda s, d: R.confidence((c := context(s, d, "pages")), _page_rules(c)), f"WITH {patterns_cte('pages')}, {_one}, z AS (SELECT premise, conclusion, {support_of('premise')} AS premise_cnt, {support_of('(premise | conclusion)')} AS support_cnt FROM q) SELECT premise, conclusion, premise_cnt, support_cnt, CAST(support_cnt AS DOUBLE) / n.n AS support, CASE WHEN premise_cnt > 0 THEN CAST(support_cnt AS DOUBLE) / premise_cnt END AS confidence FROM z, n")


def _derived(s: SparkSession, d: str) -> DataFrame:
    ctx = context(s, d, "orders")
    cpt = staged(C.intersection_fixpoint(ctx))
    edges = staged(G.cover_edges(ctx, cpt))
    rules = staged(_rules(s, d, "orders", 0.1, 0.5))
    out = R.derive_rule(ctx, edges, rules, cpt)
    return out.select("premise", "conclusion", "premise_cnt", "support_cnt", (F.abs(F.col("chained") - F.col("direct")) < 1e-9).alias("agrees"))


_add("rule_derivation_orders", _derived, f"WITH {sets_cte('orders', '0.1')} SELECT premise, conclusion, premise_cnt, support_cnt, TRUE AS agrees FROM ({_rule_sql('0.1', '0.5')})")
_add("rule_laws_orders", lambda s, d: R.check_rule_laws(context(s, d, "orders"), staged(_rules(s, d, "orders", 0.1, 0.5))), " UNION ALL ".join(f"SELECT '{x}' AS law, CAST(0 AS BIGINT) AS violations" for x in R.LAWS))
_add("exploration_suppliers", lambda s, d: R.Exploration(Context((c := context(s, d, "suppliers")).rows.orderBy("obj").limit(3), c.attrs), c).run(), stem_sql("suppliers").replace("AS premise, closure, support_cnt FROM", "AS premise, closure FROM"))


def _report(name: str, share: str, confs: list[str]) -> str:
    stem = stem_sql(name).replace(f"WITH {sets_cte(name, '0')}, ", "", 1)
    head, _, tail = stem.partition(" SELECT mask AS premise")
    tail = "SELECT mask AS premise" + tail
    rows = " UNION ALL ".join(
        f"SELECT CAST({float(share) * 100} AS DOUBLE) AS minsupp_pct, (SELECT count(*) FROM r WHERE s = a AND s >= {c} * a) AS exact_rules, (SELECT count(*) FROM st, n WHERE support_cnt >= {share} * n.n) AS stem_basis, CAST({float(c) * 100} AS DOUBLE) AS minconf_pct, (SELECT count(*) FROM r WHERE s < a AND s >= {c} * a) AS approximate_rules, (SELECT count(*) FROM e, n WHERE upper <> 0 AND lower_cnt >= {share} * n.n AND lower_cnt >= {c} * upper_cnt) AS neighbour_basis"
        for c in confs
    )
    return f"WITH {sets_cte(name, share)}, {head}, st AS MATERIALIZED ({tail}), cpt AS MATERIALIZED (SELECT closure AS intent, max(support_cnt) AS support_cnt FROM w GROUP BY closure), {edges_cte()}, r AS MATERIALIZED (SELECT a.support_cnt AS a, f.support_cnt AS s FROM f, f a WHERE a.mask <> f.mask AND (f.mask & a.mask) = a.mask) {rows}"


for _name, _share in (("basket_types", "0.05"), ("conversations", "0.3"), ("orders", "0.1")):
    _add(f"basis_report_{_name}", lambda s, d, n=_name, m=_share: Q.basis_report(context(s, d, n), float(m), [0.9, 0.7, 0.5, 0.3]), _report(_name, _share, ["0.9", "0.7", "0.5", "0.3"]))

# Scaling
_SCALES: dict[str, tuple[str, str, str, S.Scale]] = {
    "nominal": ("part", "p_partkey", "p_type", S.nominal(["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"])),
    "ordinal": ("part", "p_partkey", "p_retailprice", S.ordinal([925, 950, 975])),
    "interordinal": ("part", "p_partkey", "p_size", S.interordinal([10, 20, 30, 40])),
    "biordinal": ("customer", "c_custkey", "c_acctbal", S.biordinal([0, 1000], [3000, 6000])),
    "dichotomic": ("labels", "doc_id", "toxic", S.dichotomic()),
    "table": ("part", "p_partkey", "p_brand", S.Scale.from_table(["Brand#1", "Brand#2", "Brand#3"], ["low", "odd"], [[True, True], [True, False], [False, True]])),
}
for _kind, (_table, _obj, _col, _scale) in _SCALES.items():
    _n = len(_scale.tests)
    _mask = " + ".join(f"CASE WHEN {t.format(c=_col)} THEN {1 << (_n - i)} ELSE 0 END" for i, t in enumerate(_scale.tests.values(), 1))
    _add(f"scale_{_kind}_{_table}", lambda s, d, t=_table, o=_obj, c=_col, x=_scale: S.plain_scale(load(s, d, t), o, {c: x}).patterns, f"SELECT CAST({_mask} AS BIGINT) AS mask, CAST(count(*) AS BIGINT) AS weight FROM {_table} GROUP BY 1")
_add("scale_wide_triples_part", lambda s, d: S.to_triples(load(s, d, "part"), "p_partkey", ["p_type", "p_brand"]), "SELECT p_partkey AS g, 'p_type' AS m, p_type AS w FROM part WHERE p_type IS NOT NULL UNION ALL SELECT p_partkey, 'p_brand', p_brand FROM part WHERE p_brand IS NOT NULL")
_add("scale_functional_part", lambda s, d: S.check_functional(S.to_triples(load(s, d, "part"), "p_partkey", ["p_type", "p_brand"])), "SELECT CAST(0 AS BIGINT) AS g, '' AS m, CAST(0 AS BIGINT) AS values WHERE FALSE")
_bands = [(1, 1.0, 15.0), (2, 10.0, 30.0), (3, 31.0, 50.0)]
_add("interval_band_lineitem", lambda s, d: S.band_join(load(s, d, "lineitem"), "l_quantity", s.createDataFrame(_bands, "band int, low double, high double")).groupBy("band").agg(F.count(F.lit(1)).alias("lines")), "SELECT band, count(*) AS lines FROM lineitem JOIN (VALUES (1, 1.0, 15.0), (2, 10.0, 30.0), (3, 31.0, 50.0)) b(band, low, high) ON l_quantity BETWEEN low AND high GROUP BY band")

# Helper families
_add("context_profile_lineitem", lambda s, d: Q.context_profile(context(s, d, "lineitem")), f"WITH {patterns_cte('lineitem')} SELECT CAST(sum(weight) AS BIGINT) AS objects, CAST({SPECS['lineitem'].n} AS BIGINT) AS items, count(*) AS patterns, CAST(sum(bit_count(mask) * weight) AS DOUBLE) / sum(weight) AS average_row FROM p")
_add("cube_vs_support_part", lambda s, d: Q.cube_supports(load(s, d, "part"), ["p_type", "p_brand"]), "SELECT p_type, p_brand, count(*) AS support_cnt, CAST(grouping_id(p_type, p_brand) AS BIGINT) AS gid FROM part GROUP BY CUBE (p_type, p_brand)")
_add("rollup_orders", lambda s, d: load(s, d, "orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count(F.lit(1)).alias("support_cnt")), "SELECT o_orderstatus, o_orderpriority, count(*) AS support_cnt FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")
_add("window_rank_concepts", lambda s, d: Q.rank_concepts(C.intersection_fixpoint(context(s, d, "part"))), f"WITH RECURSIVE {concepts_cte('part')}, z AS (SELECT intent, support_cnt, CAST(bit_count(intent) AS BIGINT) AS k FROM cpt) SELECT *, row_number() OVER (PARTITION BY k ORDER BY support_cnt DESC, intent) AS nth, rank() OVER (PARTITION BY k ORDER BY support_cnt DESC) AS rnk, dense_rank() OVER (PARTITION BY k ORDER BY support_cnt DESC) AS dense, ntile(4) OVER (PARTITION BY k ORDER BY support_cnt DESC, intent) AS tile, round(percent_rank() OVER (PARTITION BY k ORDER BY support_cnt DESC), 9) AS pct FROM z")
_add("topk_concepts_lineitem", lambda s, d: Q.top_concepts(C.intersection_fixpoint(context(s, d, "lineitem")), 7), f"WITH RECURSIVE {concepts_cte('lineitem')} SELECT intent, support_cnt FROM cpt ORDER BY support_cnt DESC, intent LIMIT 7")
_add("setops_intents", lambda s, d: G.diff(C.intersection_fixpoint(c := context(s, d, "part")), K.iceberg(c, 0.05)), f"WITH RECURSIVE {concepts_cte('part')} SELECT intent FROM cpt, n WHERE support_cnt < 0.05 * n.n")
_add("lectic_previous_part", lambda s, d: L.with_previous((c := context(s, d, "part")), L.lectic_enumerate(c), 16), f"WITH RECURSIVE {concepts_cte('part')} SELECT intent, support_cnt, lag(intent) OVER (ORDER BY intent) AS previous FROM cpt")
_add("clusters_part", lambda s, d: G.clusters((c := context(s, d, "part")), K.iceberg(c, 0.1), 5).groupBy("intent").agg(F.count(F.lit(1)).alias("members")), f"WITH RECURSIVE {concepts_cte('part')} SELECT intent, support_cnt AS members FROM cpt ORDER BY support_cnt DESC, intent LIMIT 5")
_add("compare_methods_orders", lambda s, d: Q.compare_methods(context(s, d, "orders"), 0.1))

for _name, (_run, _text) in X.queries(patterns_cte, concepts_cte, sets_cte, support_of).items():
    _add(_name, _run, _text)
for _name, (_run, _text) in E.queries(patterns_cte, concepts_cte, sets_cte, edges_cte, support_of, closure_of, _rule_sql, stem_sql, _report).items():
    _add(_name, _run, _text)


def queries() -> dict[str, Query]:
    return {k: run for k, (run, _) in _found.items()}


def oracle_sql() -> dict[str, str]:
    return {k: sql for k, (_, sql) in _found.items() if sql}
