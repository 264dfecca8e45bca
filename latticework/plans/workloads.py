"""The reference's experiment and example workloads, re-expressed on the given tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators import concepts as C
from latticework.operators import diagram as D
from latticework.operators import itemsets as I
from latticework.operators import keysets as K
from latticework.operators import lattice as G
from latticework.operators import lectic as L
from latticework.operators import measures as Q
from latticework.operators import rules as R
from latticework.operators.context import Context
from latticework.plans.contexts import KINDS, context, dense_context, tokens_context
from latticework.plans.staging import staged
from latticework.sources.tables import load
from latticework.streaming import contexts as T


#: Rows as item lists: the items in order, the table and its item columns in SQL that both engines share (null: no item).
LISTS = {
    "toy": (["A", "N", "q10", "q25"], "lineitem", ["l_returnflag", "CASE WHEN l_quantity >= 10 THEN 'q10' END", "CASE WHEN l_quantity >= 25 THEN 'q25' END"]),
    "ten": (["F", "O", "soon", "t100", "t200"], "orders", ["o_orderstatus", "CASE WHEN o_orderpriority < '3' THEN 'soon' END", "CASE WHEN o_totalprice >= 100000 THEN 't100' END", "CASE WHEN o_totalprice >= 200000 THEN 't200' END"]),
}


def list_trace(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """(k, candidates, keys, weighed, inferred) of mining a table's rows given as item lists."""
    items, table, columns = LISTS[name]
    own = load(spark, sf_dir, table).select(F.lit(0).cast("long").alias("obj"), F.array(*(F.expr(c) for c in columns)).alias("items"))
    return K.mine_keys(Context.from_transactions(own, "obj", "items", items)).trace


def list_trace_sql(name: str) -> str:
    """The same by an exhaustive sweep: keys, sets all of whose parts are keys, and other unions of a key and one item."""
    items, table, columns = LISTS[name]
    n = len(items)
    mask = " + ".join(f"CASE WHEN '{x}' IN ({', '.join(columns)}) THEN {1 << (n - i)} ELSE 0 END" for i, x in enumerate(items, 1))
    smaller = lambda a, b: f"({a}.mask & {b}.mask) = {b}.mask AND bit_count({b}.mask) = bit_count({a}.mask) - 1"
    return f"""WITH o AS (SELECT CAST({mask} AS BIGINT) AS mask FROM {table}), p AS MATERIALIZED (SELECT mask, count(*) AS weight FROM o GROUP BY mask),
s AS MATERIALIZED (SELECT CAST(range AS BIGINT) AS mask FROM range(0, {1 << n})), w AS MATERIALIZED (SELECT s.mask, coalesce(sum(p.weight), 0) AS support_cnt FROM s LEFT JOIN p ON (p.mask & s.mask) = s.mask GROUP BY s.mask),
x AS MATERIALIZED (SELECT a.mask FROM w a WHERE NOT EXISTS (SELECT 1 FROM w b WHERE {smaller('a', 'b')} AND b.support_cnt = a.support_cnt)),
c AS MATERIALIZED (SELECT s.mask FROM s WHERE s.mask <> 0 AND NOT EXISTS (SELECT 1 FROM s b WHERE {smaller('s', 'b')} AND b.mask NOT IN (SELECT mask FROM x))),
u AS MATERIALIZED (SELECT s.mask FROM s WHERE s.mask NOT IN (SELECT mask FROM c) AND EXISTS (SELECT 1 FROM x b WHERE {smaller('s', 'b')})),
l AS (SELECT CAST(range AS INT) AS k FROM range(1, (SELECT max(bit_count(mask)) FROM x) + 2)),
t AS (SELECT k, (SELECT count(*) FROM c WHERE bit_count(c.mask) = k) AS candidates, (SELECT count(*) FROM x WHERE bit_count(x.mask) = k) AS keys, (SELECT count(*) FROM u WHERE bit_count(u.mask) = k) AS inferred FROM l)
SELECT k, candidates, keys, candidates AS weighed, inferred FROM t"""


def marketing_cross_sell(spark: SparkSession, sf_dir: str, minsupp: float = 0.002, top: int = 20) -> DataFrame:
    """Customers by segment, region and part types bought: the best rules that end in one type."""
    cust, nation = load(spark, sf_dir, "customer"), load(spark, sf_dir, "nation")
    bought = load(spark, sf_dir, "orders").join(load(spark, sf_dir, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).join(load(spark, sf_dir, "part"), F.col("l_partkey") == F.col("p_partkey")).groupBy("o_custkey", "p_type").agg(F.count(F.lit(1)).alias("lines")).where("lines >= 4")
    base = cust.join(nation, F.col("c_nationkey") == F.col("n_nationkey"))
    types = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
    segments = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
    a = Context.from_predicates(base, "c_custkey", {x: F.col("c_mktsegment") == x for x in segments} | {f"region {r}": F.col("n_regionkey") == r for r in range(5)})
    b = Context.grouped(bought, "o_custkey", {x: F.col("p_type") == x for x in types})
    ctx = a.appose(b)
    rules = R.all_rules(ctx, staged(I.frequent_itemsets(ctx, minsupp)[0]), 0.3)
    one = rules.where((bits.size(F.col("conclusion")) == 1) & (F.col("conclusion") < (1 << len(types))))
    return R.top_rules(one, top)


def flight_like_events(spark: SparkSession, sf_dir: str) -> Context:
    """Events by kind, hour band, weekday and value band."""
    ts = F.col("ts").cast("timestamp")
    preds = {k: F.col("event_type") == k for k in KINDS} | {f"hour {h}": F.floor(F.hour(ts) / 6) == h for h in range(4)}
    preds |= {"weekend": F.dayofweek(ts).isin(1, 7), "value>=25": F.col("value") >= 25, "value>=50": F.col("value") >= 50}
    return Context.from_predicates(load(spark, sf_dir, "events"), "event_id", preds)


FLIGHT_SQL = "SELECT event_id AS obj, CAST(" + " + ".join(f"CASE WHEN {p} THEN {1 << (12 - i)} ELSE 0 END" for i, p in enumerate([f"event_type = '{k}'" for k in KINDS] + [f"hour(ts) // 6 = {h}" for h in range(4)] + ["dayofweek(ts) IN (0, 6)", "value >= 25", "value >= 50"], 1)) + " AS BIGINT) AS mask FROM events"

FOLDERS = {"english": "lang = 'en'", "long": "n_chars >= 4000", "mail": "text LIKE '%@%'", "licence": "text LIKE '%icensed under%'", "junk": "text LIKE '%$$$%' OR text LIKE '%!!%'", "digits": "text LIKE '%555-%'"}


def mail_folders(spark: SparkSession, sf_dir: str) -> Context:
    """Documents in several folders at once: any order of conditions leads to the same set."""
    return Context.from_predicates(load(spark, sf_dir, "documents"), "doc_id", FOLDERS)


FOLDER_SQL = "SELECT doc_id AS obj, CAST(" + " + ".join(f"CASE WHEN {p} THEN {1 << (6 - i)} ELSE 0 END" for i, p in enumerate(FOLDERS.values(), 1)) + " AS BIGINT) AS mask FROM documents"


def library_search(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A chain of views: language, then length, then quality; the records at the end."""
    ctx = context(spark, sf_dir, "documents")
    within = sum(bits.bit(ctx.attrs.index(a) + 1, ctx.n) for a in ("lang=en", "chars<=1500", "quality=1"))
    return ctx.zoom(within).rows.select(F.col("obj").alias("doc_id"))


def security_checks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Exact rules among status flags: (premise, closure, support_cnt)."""
    return R.stem_basis(mail_folders(spark, sf_dir))


def asof_rating(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(event_id, last_view): each purchase with the user's latest earlier view, by one window a user."""
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    own = load(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type")
    last = F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w)
    return own.withColumn("last_view", last).where("event_type = 'purchase'").select("event_id", "last_view")


def dense_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense wide workload at 90 % support: closed sets against item sets."""
    return Q.closed_vs_itemsets(dense_context(spark, sf_dir, negated=True), [0.9], with_longest=True)


def chain_confidence(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(upper, lower, chained, direct): two-edge chains of the lattice, confidences multiplied against the ratio."""
    ctx = context(spark, sf_dir, "lineitem")
    edges = staged(G.cover_edges(ctx, staged(K.iceberg(ctx, 0.1, "lectic"))))
    a, b = edges.alias("a"), edges.alias("b")
    two = a.join(b, F.col("a.lower") == F.col("b.upper"))
    chained = (F.col("a.lower_cnt") / F.col("a.upper_cnt")) * (F.col("b.lower_cnt") / F.col("b.upper_cnt"))
    return two.select(F.col("a.upper").alias("upper"), F.col("b.lower").alias("lower"), F.round(chained, 9).alias("chained"), F.round(F.col("b.lower_cnt") / F.col("a.upper_cnt"), 9).alias("direct")).distinct()


def frequent_tokens(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The lexical field: frequent concepts of documents over their commonest tokens."""
    return L.lectic_enumerate(tokens_context(spark, sf_dir, 12), 0.3)


def queries(patterns_cte, concepts_cte, sets_cte, support_of) -> dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]]:
    """Registered workloads with their SQL."""
    pattern = lambda sql: f"SELECT mask, CAST(count(*) AS BIGINT) AS weight FROM ({sql}) GROUP BY mask"
    out: dict[str, tuple] = {}
    out["trace_toy_example"] = (lambda s, d: list_trace(s, d, "toy"), list_trace_sql("toy"))
    out["trace_ten_example"] = (lambda s, d: list_trace(s, d, "ten"), list_trace_sql("ten"))
    out["marketing_cross_sell"] = (marketing_cross_sell, None)
    out["flight_like_events"] = (lambda s, d: flight_like_events(s, d).patterns, pattern(FLIGHT_SQL))
    out["flight_like_concepts"] = (lambda s, d: L.lectic_enumerate(flight_like_events(s, d), 0.05), f"WITH RECURSIVE p AS MATERIALIZED ({pattern(FLIGHT_SQL)}), n AS (SELECT sum(weight) AS n FROM p), c(m) AS (SELECT CAST(4095 AS BIGINT) UNION SELECT c.m & p.mask FROM c, p), cpt AS (SELECT m AS intent, {support_of('m')} AS support_cnt FROM c) SELECT intent, support_cnt FROM cpt, n WHERE support_cnt >= 0.05 * n.n")
    out["mail_folders_documents"] = (lambda s, d: D.node_counts((c := mail_folders(s, d)), C.intersection_fixpoint(c)), f"WITH RECURSIVE p AS MATERIALIZED ({pattern(FOLDER_SQL)}), n AS (SELECT CAST(sum(weight) AS BIGINT) AS n FROM p), c(m) AS (SELECT CAST(63 AS BIGINT) UNION SELECT c.m & p.mask FROM c, p), cpt AS (SELECT m AS intent, {support_of('m')} AS support_cnt FROM c) SELECT intent, coalesce(p.weight, 0) AS own_objects, support_cnt, support_cnt * 100.0::DOUBLE / n.n AS percent FROM cpt CROSS JOIN n LEFT JOIN p ON p.mask = intent")
    out["library_search_documents"] = (library_search, "SELECT d.doc_id FROM documents d JOIN labels b ON d.doc_id = b.doc_id WHERE lang = 'en' AND n_chars <= 1500 AND quality = 1")
    out["security_checks_documents"] = (security_checks, None)
    out["asof_rating_events"] = (asof_rating, "SELECT event_id, last_view FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_view FROM events) WHERE event_type = 'purchase'")
    out["dense_closed_vs_itemsets"] = (dense_rules, None)
    out["chain_confidence_lineitem"] = (chain_confidence, None)
    out["lexical_field_documents"] = (frequent_tokens, None)
    n = len(KINDS)
    mask = "CAST(bit_or(CASE event_type " + " ".join(f"WHEN '{k}' THEN {1 << (n - i)}" for i, k in enumerate(KINDS, 1)) + " ELSE 0 END) AS BIGINT)"
    out["stream_tumbling_context"] = (lambda s, d: T.windowed_context(load(s, d, "events"), KINDS, "1 day").select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "user_id", "mask"), f"SELECT strftime(date_trunc('day', ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, {mask} AS mask FROM events GROUP BY 1, 2")
    out["stream_sliding_support"] = (lambda s, d: T.moving_support(load(s, d, "events"), KINDS, 0b11000, "2 days", "1 day").groupBy("start").agg(F.sum("has").alias("support_cnt")).select(F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "support_cnt"), f"WITH e AS (SELECT user_id, event_type, unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS w FROM events), g AS (SELECT w, user_id, {mask} AS mask FROM e GROUP BY 1, 2) SELECT strftime(w, '%Y-%m-%d %H:%M:%S') AS start, CAST(sum(CASE WHEN (mask & 24) = 24 THEN 1 ELSE 0 END) AS BIGINT) AS support_cnt FROM g GROUP BY 1")
    out["stream_session_context"] = (lambda s, d: T.session_context(load(s, d, "events"), KINDS, "4 hours").groupBy("mask").agg(F.count(F.lit(1)).alias("weight")), f"WITH e AS (SELECT *, CASE WHEN ts < lag(ts) OVER w + INTERVAL 4 HOUR THEN 0 ELSE 1 END AS fresh FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sess FROM e), m AS (SELECT user_id, sess, {mask} AS mask FROM g GROUP BY 1, 2) SELECT mask, count(*) AS weight FROM m GROUP BY mask")
    out["stream_click_purchase"] = (lambda s, d: T.followed_by(load(s, d, "events"), "click", "purchase", "6 hours").groupBy("user_id").agg(F.count(F.lit(1)).alias("pairs")), "SELECT a.user_id, count(*) AS pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 6 HOUR GROUP BY 1")
    return out
