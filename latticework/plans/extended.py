"""Further registered queries: traces, bases, wide rule tables, workloads and live streams, with their SQL."""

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
from latticework.operators import vertical as B
from latticework.operators import wide as W
from latticework.operators.context import Context
from latticework.plans.contexts import KINDS, SPECS, context, wide_lineitem
from latticework.plans.staging import staged
from latticework.sources.tables import load
from latticework.streaming import live as T

Query = Callable[[SparkSession, str], DataFrame]

#: The nominal source columns of the dense experiment: name and value as SQL that both engines share.
NOMINAL = {
    "flag": "l_returnflag", "status": "l_linestatus", "quantity": "CAST(floor((l_quantity - 1) / 10) AS INT)", "discount": "CAST(round(l_discount * 100) AS INT)",
    "tax": "CAST(round(l_tax * 100) AS INT)", "shipyear": "year(l_shipdate)", "shipmonth": "month(l_shipdate)", "line": "l_linenumber", "ostatus": "o_orderstatus",
    "priority": "substring(o_orderpriority, 1, 1)", "oyear": "year(o_orderdate)", "total": "CAST(floor(o_totalprice / 100000) AS INT)", "segment": "c_mktsegment", "region": "n_regionkey",
    "nation": "c_nationkey", "balance": "CAST(floor(c_acctbal / 3000) AS INT)", "type": "p_type", "brand": "p_brand", "size": "CAST(floor((p_size - 1) / 10) AS INT)", "price": "CAST(floor(p_retailprice / 25) AS INT)",
}
#: The negated columns: 25 brands, 25 nations, 12 months and 11 discounts, 73 in all.
NEGATED = [(f"brand {i}", f"p_brand <> 'Brand#{i}'") for i in range(1, 26)] + [(f"nation {i}", f"c_nationkey <> {i}") for i in range(25)] + [(f"month {i}", f"month(l_shipdate) <> {i}") for i in range(1, 13)] + [(f"discount {i}", f"CAST(round(l_discount * 100) AS INT) <> {i}") for i in range(11)]
WIDE_SQL = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN part ON l_partkey = p_partkey"


def nominal_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(items, weight): 20 crosses a line (weight 1), one a source column; items are hashes of column and value."""
    wide = wide_lineitem(spark, sf_dir)
    items = F.array(*(F.xxhash64(F.lit(k), F.expr(v)) for k, v in NOMINAL.items()))
    return wide.select(items.alias("items"), F.lit(1).cast("long").alias("weight"))


def negated_baskets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(items, weight): the columns 0..72 that hold for a line (null: does not), and how many lines hold the same."""
    wide = wide_lineitem(spark, sf_dir)
    # Every predicate excludes one value of one of four columns, so lines are merged by these first.
    parts = [p.split(" <> ") for _, p in NEGATED]
    columns = {c: f"c{i}" for i, c in enumerate(dict.fromkeys(c for c, _ in parts))}
    merged = wide.groupBy(*(F.expr(c).alias(x) for c, x in columns.items())).agg(F.count(F.lit(1)).alias("weight"))
    items = F.array(*(F.when(F.expr(f"{columns[c]} <> {v}"), F.lit(i).cast("long")) for i, (c, v) in enumerate(parts)))
    return merged.select(items.alias("items"), "weight")


def _frequent(rows: DataFrame, least: Callable[[int], int]) -> tuple[DataFrame, int]:
    """The frequent sets of weighed baskets and the number of lines, from one run of their plan."""
    columns = B.bit_columns(rows, "items", "weight")
    total = B.n_rows(columns)
    return staged(I.dense_itemsets(rows, "items", total, least(total), "weight", columns)), total


def _wide_report(baskets: Callable, minsupp: float, confs: list[float]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sets, total = _frequent(baskets(spark, sf_dir), lambda total: W.least_count(minsupp, total))
        return W.basis_report(sets, total, minsupp, confs)

    return run


def _sizes(baskets: Callable, share: tuple[int, int]) -> Query:
    """(k, itemsets, closed): frequent and closed sets by size."""

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        sets, total = _frequent(baskets(spark, sf_dir), lambda total: max(1, -(-share[0] * total // share[1])))
        closed = W.closures(staged(W.with_empty(sets, total))).where(F.size("items") > 0)
        return closed.groupBy(F.size("items").cast("long").alias("k")).agg(F.count(F.lit(1)).alias("itemsets"), F.count_if(F.col("items") == F.col("closure")).alias("closed"))

    return run


def _bases(spark: SparkSession, sf_dir: str, name: str, share: float, conf: float) -> DataFrame:
    """Every frequent rule derived from the two bases alone, next to the check that the chain gives the same confidence."""
    ctx = context(spark, sf_dir, name)
    stem = staged(R.stem_basis(ctx, share).select("premise", "closure"))
    cpt = staged(K.iceberg(ctx, share))
    basis = staged(R.neighbour_basis(ctx, G.cover_edges(ctx, cpt), share, 0, include_empty_premise=True))
    rules = staged(R.all_rules(ctx, staged(I.frequent_itemsets(ctx, share)[0]), conf))
    out = R.derive_from_bases(stem, basis, rules.select("premise", "conclusion"), ctx.n)
    return out.select("premise", "conclusion", "premise_cnt", "support_cnt", (F.abs(F.col("chained") - F.col("support_cnt") / F.col("premise_cnt")) < 1e-9).alias("agrees"))


def brand_cross_selling(spark: SparkSession, sf_dir: str, minsupp: float = 0.02) -> DataFrame:
    """Customers by segment, region and brands bought often: neighbour rules that end in brands alone."""
    base = load(spark, sf_dir, "customer").join(load(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    lines = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey"))
    bought = lines.groupBy("o_custkey", "p_brand").agg(F.count(F.lit(1)).alias("lines")).where("lines >= 3")
    segments, brands = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"], [f"Brand#{i}" for i in range(1, 26)]
    a = Context.from_predicates(base, "c_custkey", {x: F.col("c_mktsegment") == x for x in segments} | {f"region {r}": F.col("n_regionkey") == r for r in range(5)})
    ctx = a.appose(Context.grouped(bought, "o_custkey", {x: F.col("p_brand") == x for x in brands}))
    cpt = staged(K.iceberg(ctx, minsupp, "lectic"))
    basis = R.neighbour_basis(ctx, G.cover_edges(ctx, cpt), minsupp, 0.05)
    return basis.where(F.col("conclusion") < (1 << 25)).select("premise", "conclusion", "premise_cnt", "support_cnt")


def _json_bands(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Events by the keys of their JSON properties: a map column, one row a key (a lateral view)."""
    own = load(spark, sf_dir, "events")
    rows = spark.sql("SELECT k, v FROM {events} LATERAL VIEW explode(from_json(props, 'map<string,string>')) m AS k, v", events=own).withColumnsRenamed({"k": "key", "v": "value"})
    return rows.groupBy("key").agg(F.count(F.lit(1)).alias("events"), F.count_distinct("value").alias("kinds"))


def _reachable(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(upper, lower): all pairs on the way down the lattice, by recursive SQL over its neighbours."""
    ctx = context(spark, sf_dir, "suppliers")
    G.cover_edges(ctx, staged(C.intersection_fixpoint(ctx))).createOrReplaceTempView("neighbours_of_suppliers")
    return spark.sql("WITH RECURSIVE down(upper, lower) AS (SELECT upper, lower FROM neighbours_of_suppliers UNION ALL SELECT d.upper, e.lower FROM down d JOIN neighbours_of_suppliers e ON d.lower = e.upper) SELECT DISTINCT upper, lower FROM down")


def _orders_by_rule(name: str, sets: str, n: int) -> str:
    """Lectic trace: every tried set of each intent before the accepted one."""
    full = (1 << n) - 1
    return f"""WITH RECURSIVE {sets}, i AS MATERIALIZED (SELECT DISTINCT closure AS a FROM w), nxt AS MATERIALIZED (SELECT a, (SELECT min(b.a) FROM i b WHERE b.a > i.a) AS b FROM i),
t AS (SELECT a, b, {n} - CAST(range AS INT) AS attr, CAST(range AS INT) AS p, ((a >> (CAST(range AS INT) + 1)) << (CAST(range AS INT) + 1)) | (1::BIGINT << CAST(range AS INT)) AS tried FROM nxt, range(0, {n}) WHERE a <> {full} AND (a >> CAST(range AS INT)) & 1 = 0),
c AS (SELECT t.*, w.closure FROM t JOIN w ON w.mask = t.tried), tested AS (SELECT *, (closure >> (p + 1)) = (a >> (p + 1)) AS accepted FROM c),
g AS (SELECT *, min(CASE WHEN accepted THEN p END) OVER (PARTITION BY a) AS stop FROM tested)
SELECT CAST(row_number() OVER (ORDER BY a, p) AS INT) AS step, a, CAST(attr AS INT) AS attr, tried, closure, accepted FROM g WHERE p <= stop"""


def queries(patterns_cte, concepts_cte, sets_cte, edges_cte, support_of, closure_of, rule_sql, stem_sql, report) -> dict[str, tuple[Query, str | None]]:
    out: dict[str, tuple[Query, str | None]] = {}
    full = lambda name: bits.full(SPECS[name].n)
    singles = lambda name: " UNION ALL ".join(f"SELECT CAST({i} AS INT) AS attr, CAST({1 << (SPECS[name].n - i)} AS BIGINT) AS b" for i in range(1, SPECS[name].n + 1))

    # Contexts from other shapes of tables
    pairs = "SELECT DISTINCT user_id AS obj, event_type AS attr FROM events WHERE event_type IS NOT NULL"
    kinds = sorted(KINDS)
    incidence = " + ".join(f"max(CASE WHEN attr = '{k}' THEN {1 << (len(kinds) - 1 - i)} ELSE 0 END)" for i, k in enumerate(kinds))
    out["context_from_incidence_events"] = (lambda s, d: Context.from_incidence(load(s, d, "events"), "user_id", "event_type").patterns, f"WITH i AS ({pairs}), o AS (SELECT obj, CAST({incidence} AS BIGINT) AS mask FROM i GROUP BY obj) SELECT mask, count(*) AS weight FROM o GROUP BY mask")
    transposed = "SELECT CAST(n_regionkey + 1 AS BIGINT) AS obj, CAST(sum(1::BIGINT << (24 - CAST(n_nationkey AS INT))) AS BIGINT) AS mask FROM nation GROUP BY 1"
    out["context_transposed_nations"] = (lambda s, d: Context.from_predicates(load(s, d, "nation"), "n_nationkey", {f"region {r}": F.col("n_regionkey") == r for r in range(5)}).transpose().rows, transposed)
    out["context_subposed_parts"] = (lambda s, d: (c := context(s, d, "part")).subpose(c).patterns, f"WITH {patterns_cte('part')} SELECT mask, 2 * weight AS weight FROM p")
    out["concept_test_part"] = (lambda s, d: s.createDataFrame([(m, V.is_concept((c := context(s, d, "part")), V.derive_attributes(c, m), m)) for m in (0b100000000000, 0b100000001000, 0b100000000110)], "mask long, closed boolean"), f"WITH {patterns_cte('part')}, q(mask) AS (VALUES ({0b100000000000}::BIGINT), ({0b100000001000}::BIGINT), ({0b100000000110}::BIGINT)) SELECT mask, {closure_of('q.mask', full('part'))} = mask AS closed FROM q")
    out["derive_objects_by_brand"] = (
        lambda s, d: context(s, d, "part").rows.join(load(s, d, "part").select(F.col("p_partkey").alias("obj"), "p_brand"), "obj").groupBy("p_brand").agg(F.bit_and("mask").alias("mask")),
        f"SELECT p_brand, bit_and(CAST({_mask('part')} AS BIGINT)) AS mask FROM part GROUP BY p_brand",
    )
    out["lectic_symmetric_suppliers"] = (lambda s, d: L.lectic_enumerate(context(s, d, "suppliers"), symmetries=[[1, 2, 3, 4, 5]]), f"WITH RECURSIVE {concepts_cte('suppliers')} SELECT intent, support_cnt FROM cpt")
    irreducible = f"WITH {patterns_cte('part')}, b AS ({singles('part')}), c AS (SELECT attr, b, {closure_of('b', full('part'))} AS cl FROM b), l AS (SELECT x.attr, x.b, coalesce(bit_or(y.b), 0) AS larger FROM c x LEFT JOIN c y ON (x.cl & y.b) = y.b AND y.cl <> x.cl GROUP BY x.attr, x.b) SELECT attr, EXISTS (SELECT 1 FROM p WHERE (p.mask & l.larger) = l.larger AND (p.mask & l.b) = 0) AS irreducible FROM l"
    out["irreducible_flags_part"] = (lambda s, d: context(s, d, "part").irreducible().select("attr", "irreducible"), irreducible)
    out["irreducible_flags_documents"] = (lambda s, d: context(s, d, "documents").irreducible().select("attr", "irreducible"), irreducible.replace(patterns_cte("part"), patterns_cte("documents")).replace(singles("part"), singles("documents")).replace(closure_of("b", full("part")), closure_of("b", full("documents"))))
    out["lectic_trace_conversations"] = (lambda s, d: L.lectic_trace(context(s, d, "conversations")), _orders_by_rule("conversations", sets_cte("conversations", "0"), SPECS["conversations"].n))
    trace = f"WITH {sets_cte('orders', '0')}, k AS MATERIALIZED (SELECT a.mask, bit_count(a.mask) AS k FROM w a WHERE NOT EXISTS (SELECT 1 FROM w b WHERE (a.mask & b.mask) = b.mask AND bit_count(b.mask) = bit_count(a.mask) - 1 AND b.support_cnt = a.support_cnt)), c AS (SELECT s.mask, bit_count(s.mask) AS k FROM s WHERE bit_count(s.mask) > 0 AND NOT EXISTS (SELECT 1 FROM w b WHERE (s.mask & b.mask) = b.mask AND bit_count(b.mask) = bit_count(s.mask) - 1 AND b.mask NOT IN (SELECT mask FROM k))) SELECT CAST(k AS INT) AS k, count(*) AS candidates, count(*) FILTER (WHERE mask IN (SELECT mask FROM k)) AS keys FROM c GROUP BY k"
    out["keyset_levels_orders"] = (lambda s, d: K.mine_keys(context(s, d, "orders")).trace.where("candidates > 0").select("k", "candidates", "keys"), trace)

    # Rules and bases
    for name, share in (("orders", "0.1"), ("conversations", "0.3"), ("lineitem", "0.1")):
        out[f"rules_from_bases_{name}"] = (lambda s, d, n=name, m=share: _bases(s, d, n, float(m), 0.5), f"WITH {sets_cte(name, share)} SELECT premise, conclusion, premise_cnt, support_cnt, TRUE AS agrees FROM ({rule_sql(share, '0.5')})")
    planted = "SELECT a.upper, b.lower FROM e a JOIN e b ON a.lower = b.upper"
    out["spare_rules_planted_suppliers"] = (
        lambda s, d: R.spare_rules((e := R.cover_edges_of(context(s, d, "suppliers")).select("upper", "lower")).unionAll(e.alias("a").join(e.alias("b"), F.col("a.lower") == F.col("b.upper")).select("a.upper", "b.lower").distinct())),
        f"WITH RECURSIVE {concepts_cte('suppliers')}, {edges_cte()} SELECT DISTINCT * FROM ({planted})",
    )
    out["rule_diagram_suppliers"] = (
        lambda s, d: R.rule_diagram((c := context(s, d, "suppliers")), (x := staged(C.intersection_fixpoint(c))), staged(G.cover_edges(c, x))).where("kind = 'approximate'").select("upper", "lower", F.round("confidence", 9).alias("confidence")),
        f"WITH RECURSIVE {concepts_cte('suppliers')}, {edges_cte()} SELECT upper, lower, round(CAST(lower_cnt AS DOUBLE) / upper_cnt, 9) AS confidence FROM e WHERE upper_cnt > 0",
    )
    for name, share in (("lineitem", "0.3"), ("documents", "0.3")):
        out[f"basis_report_{name}"] = (lambda s, d, n=name, m=share: Q.basis_report(context(s, d, n), float(m), [0.9, 0.7, 0.5, 0.3]), report(name, share, ["0.9", "0.7", "0.5", "0.3"]))
    out["chain_confidences_lineitem"] = (
        lambda s, d: _chains(context(s, d, "lineitem")),
        f"WITH RECURSIVE {concepts_cte('lineitem')}, i AS (SELECT cpt.* FROM cpt, n WHERE support_cnt >= 0.1 * n.n), {edges_cte().replace('FROM cpt a, cpt b', 'FROM i a, i b').replace('FROM cpt x', 'FROM i x')} SELECT DISTINCT a.upper, b.lower, round(CAST(b.lower_cnt AS DOUBLE) / a.upper_cnt, 9) AS confidence FROM e a JOIN e b ON a.lower = b.upper",
    )
    for name in ("lineitem", "documents", "customer", "part"):
        out[f"all_closed_{name}"] = (lambda s, d, n=name: Q.closed_vs_itemsets(context(s, d, n), [0]).select("closed"), f"WITH RECURSIVE {concepts_cte(name)} SELECT count(*) AS closed FROM cpt")

    # Wide rule tables
    out["wide_report_nominal"] = (_wide_report(nominal_baskets, 0.1, [0.9, 0.7, 0.5, 0.3]), None)
    out["wide_report_negated"] = (_wide_report(negated_baskets, 0.9, [0.95, 0.9, 0.85, 0.8]), None)
    columns = " UNION ALL ".join(f"SELECT t, '{k}' AS c, CAST({v} AS VARCHAR) AS v FROM r" for k, v in NOMINAL.items())
    out["wide_items_nominal"] = (
        lambda s, d: nominal_baskets(s, d).select(F.explode("items").alias("i")).groupBy("i").agg(F.count(F.lit(1)).alias("lines")).groupBy("lines").agg(F.count(F.lit(1)).alias("items")),
        f"WITH r AS MATERIALIZED (SELECT row_number() OVER () AS t, * FROM {WIDE_SQL}), i AS ({columns}), c AS (SELECT c, v, count(*) AS lines FROM i GROUP BY c, v) SELECT lines, count(*) AS items FROM c GROUP BY lines",
    )
    half, rest = NEGATED[:40], NEGATED[40:]
    word = lambda part: " + ".join(f"CASE WHEN {p} THEN {1 << i}::BIGINT ELSE 0 END" for i, (_, p) in enumerate(part))
    union_bits = " UNION ALL ".join([f"SELECT {i} AS i, {1 << i}::BIGINT AS x, 0::BIGINT AS y" for i in range(40)] + [f"SELECT {40 + i}, 0::BIGINT, {1 << i}::BIGINT" for i in range(len(rest))])
    out["wide_sizes_negated"] = (
        _sizes(negated_baskets, (9, 10)),
        f"""WITH r AS MATERIALIZED (SELECT {word(half)} AS x, {word(rest)} AS y, count(*) AS weight FROM {WIDE_SQL} GROUP BY 1, 2), n AS (SELECT sum(weight) AS n FROM r), b AS ({union_bits}),
s1 AS MATERIALIZED (SELECT b.i, b.x, b.y, sum(weight) AS cnt FROM b JOIN r ON (r.x & b.x) = b.x AND (r.y & b.y) = b.y GROUP BY 1, 2, 3 HAVING sum(weight) >= 0.9 * (SELECT n FROM n)),
s2 AS MATERIALIZED (SELECT a.i, b.i AS j, a.x | b.x AS x, a.y | b.y AS y, sum(weight) AS cnt FROM s1 a JOIN s1 b ON a.i < b.i JOIN r ON (r.x & (a.x | b.x)) = (a.x | b.x) AND (r.y & (a.y | b.y)) = (a.y | b.y) GROUP BY 1, 2, 3, 4 HAVING sum(weight) >= 0.9 * (SELECT n FROM n)),
s3 AS MATERIALIZED (SELECT a.i, a.j, b.j AS k, a.x | b.x AS x, a.y | b.y AS y, sum(weight) AS cnt FROM s2 a JOIN s2 b ON a.i = b.i AND a.j < b.j JOIN r ON (r.x & (a.x | b.x)) = (a.x | b.x) AND (r.y & (a.y | b.y)) = (a.y | b.y) GROUP BY 1, 2, 3, 4, 5 HAVING sum(weight) >= 0.9 * (SELECT n FROM n)),
f AS (SELECT 1 AS k, x, y, cnt FROM s1 UNION ALL SELECT 2, x, y, cnt FROM s2 UNION ALL SELECT 3, x, y, cnt FROM s3)
SELECT CAST(k AS BIGINT) AS k, count(*) AS itemsets, count(*) FILTER (WHERE NOT EXISTS (SELECT 1 FROM f g WHERE g.k = f.k + 1 AND g.cnt = f.cnt AND (g.x & f.x) = f.x AND (g.y & f.y) = f.y)) AS closed FROM f GROUP BY k""",
    )
    out["cross_selling_brands"] = (brand_cross_selling, None)

    # Nested views
    spec = SPECS["documents"]
    names = lambda src: [a for a, s, _ in spec.attrs if s == src]
    out["nested_iceberg_documents"] = (
        lambda s, d: D.nested_view((c := context(s, d, "documents")), names("lang"), names("chars"), 0.1).where("realised").select("closure", "support_cnt").distinct(),
        f"WITH RECURSIVE {concepts_cte('documents')}, m AS (SELECT {sum(1 << (spec.n - i) for i, (_, s, _) in enumerate(spec.attrs, 1) if s == 'lang')} AS a, {sum(1 << (spec.n - i) for i, (_, s, _) in enumerate(spec.attrs, 1) if s == 'chars')} AS b), z AS (SELECT DISTINCT c.m & m.a AS o, c.m & m.b AS i FROM c, m), q AS (SELECT {closure_of('(o | i)', full('documents'))} AS closure, {support_of('(o | i)')} AS support_cnt, o, i FROM z) SELECT DISTINCT closure, support_cnt FROM q, n, m WHERE (closure & a) = o AND (closure & b) = i AND support_cnt >= 0.1 * n.n",
    )

    # Shapes of data and SQL
    out["json_properties_events"] = (_json_bands, "SELECT key, count(*) AS events, count(DISTINCT value) AS kinds FROM (SELECT unnest(json_keys(props)) AS key, props FROM events), LATERAL (SELECT json_extract_string(props, '$.' || key) AS value) GROUP BY key")
    out["recursive_pairs_suppliers"] = (_reachable, f"WITH RECURSIVE {concepts_cte('suppliers')} SELECT a.intent AS upper, b.intent AS lower FROM cpt a, cpt b WHERE a.intent <> b.intent AND (b.intent & a.intent) = a.intent")

    # Live streams
    n = len(KINDS)
    mask = "CAST(bit_or(CASE event_type " + " ".join(f"WHEN '{k}' THEN {1 << (n - i)}" for i, k in enumerate(KINDS, 1)) + " ELSE 0 END) AS BIGINT)"
    past = "(SELECT max(ts) - INTERVAL 1 HOUR FROM events)"
    out["live_tumbling_context"] = (T.tumbling, f"SELECT strftime(d, '%Y-%m-%d %H:%M:%S') AS start, user_id, {mask} AS mask FROM (SELECT date_trunc('day', ts) AS d, * FROM events) WHERE d + INTERVAL 1 DAY <= {past} GROUP BY 1, 2")
    out["live_sliding_support"] = (T.sliding, f"WITH e AS (SELECT user_id, event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS w FROM events), g AS (SELECT w, user_id, {mask} AS mask FROM e WHERE w + INTERVAL 2 DAY <= {past} GROUP BY 1, 2) SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, CAST(sum(CASE WHEN (mask & 24) = 24 THEN 1 ELSE 0 END) AS BIGINT) AS support_cnt FROM g GROUP BY 1")
    out["live_deduplicated_events"] = (T.deduplicated, "SELECT event_type, count(DISTINCT event_id) AS events FROM events GROUP BY event_type")
    out["live_click_purchase"] = (T.clicks_to_purchases, "SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR GROUP BY 1")
    out["live_events_by_segment"] = (T.with_static, "SELECT c_mktsegment, event_type, count(*) AS events FROM events JOIN customer ON user_id = c_custkey GROUP BY 1, 2")
    out["stream_incremental_lattice"] = (T.incremental_lattice, f"WITH RECURSIVE {concepts_cte('part')} SELECT intent, support_cnt FROM cpt")
    return out


def _mask(name: str) -> str:
    from latticework.plans.contexts import mask_sql

    return mask_sql(SPECS[name])


def _chains(ctx: Context) -> DataFrame:
    """(upper, lower, confidence) of all chains of two neighbours, the confidence as the chain's product."""
    edges = staged(G.cover_edges(ctx, staged(K.iceberg(ctx, 0.1, "lectic"))))
    a, b = edges.alias("a"), edges.alias("b")
    product = (F.col("a.lower_cnt") / F.col("a.upper_cnt")) * (F.col("b.lower_cnt") / F.col("b.upper_cnt"))
    return a.join(b, F.col("a.lower") == F.col("b.upper")).select("a.upper", "b.lower", F.round(product, 9).alias("confidence")).distinct()
