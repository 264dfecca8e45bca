"""The contexts of the experiment workloads on the given tables.

A context is stated once, as a FROM clause and predicates in SQL that Spark and the
oracle share; Spark compiles it to one scan and one aggregate.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from latticework.operators.context import Context
from latticework.sources.tables import load


@dataclass(frozen=True)
class Spec:
    tables: tuple[str, ...]
    source: str  # FROM clause over {table} names
    obj: str  # object id expression ('' where rows are objects)
    attrs: tuple[tuple[str, str, str], ...]  # name, source, predicate

    @property
    def n(self) -> int:
        return len(self.attrs)


def _a(source: str, **preds: str) -> tuple:
    return tuple((k, source, v) for k, v in preds.items())


def _in(col: str, source: str, values: list, quote: bool = True) -> tuple:
    return tuple((f"{source}={v}", source, f"{col} = '{v}'" if quote else f"{col} = {v}") for v in values)


def _cuts(col: str, source: str, sign: str, values: list) -> tuple:
    return tuple((f"{source}{sign}{v}", source, f"{col} {sign} {v}") for v in values)


_TYPES = ["ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"]
_SEGMENTS = ["AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"]
KINDS = ["view", "click", "purchase", "signup", "error"]

SPECS: dict[str, Spec] = {
    "lineitem": Spec(("lineitem",), "{lineitem}", "", _in("l_returnflag", "flag", ["A", "N", "R"]) + _in("l_linestatus", "status", ["F", "O"]) + _cuts("l_quantity", "quantity", ">=", [10, 25, 40]) + _cuts("l_discount", "discount", ">=", [0.02, 0.05, 0.08])),
    "part": Spec(("part",), "{part}", "p_partkey", _in("p_type", "type", _TYPES) + (("size<=15", "size", "p_size <= 15"), ("size 16-35", "size", "p_size > 15 AND p_size <= 35"), ("size>=36", "size", "p_size >= 36")) + _cuts("p_retailprice", "price", ">=", [925, 950, 975])),
    "users": Spec(("events",), "(SELECT user_id, event_type, count(*) AS c FROM {events} GROUP BY user_id, event_type) t", "user_id", tuple((f"{k}>={c}", k, f"event_type = '{k}' AND c >= {c}") for k in KINDS for c in (10, 13, 16))),
    "basket_types": Spec(("lineitem", "part"), "{lineitem} l JOIN {part} p ON l_partkey = p_partkey", "l_orderkey", _in("p_type", "type", _TYPES)),
    "basket_brands": Spec(("lineitem", "part"), "{lineitem} l JOIN {part} p ON l_partkey = p_partkey", "l_orderkey", _in("p_brand", "brand", [f"Brand#{i}" for i in range(1, 26)])),
    "suppliers": Spec(("lineitem", "orders", "customer", "nation"), "(SELECT l_suppkey, n_regionkey, count(*) AS c FROM {lineitem} l JOIN {orders} o ON l_orderkey = o_orderkey JOIN {customer} cu ON o_custkey = c_custkey JOIN {nation} na ON c_nationkey = n_nationkey GROUP BY l_suppkey, n_regionkey) t", "l_suppkey", tuple((f"region {r}", "region", f"n_regionkey = {r} AND c >= 120") for r in range(5))),
    "documents": Spec(("documents", "labels"), "{documents} d LEFT JOIN {labels} b ON d.doc_id = b.doc_id", "d.doc_id", _in("lang", "lang", ["de", "en", "es", "fr"]) + _cuts("n_chars", "chars", "<=", [500, 1500, 4000]) + _cuts("n_chars", "chars", ">", [500, 1500, 4000]) + (("quality=1", "quality", "quality = 1"), ("quality=0", "quality", "quality = 0"), ("toxic=1", "toxic", "toxic = 1"), ("toxic=0", "toxic", "toxic = 0"))),
    "customer": Spec(("customer", "nation"), "{customer} c JOIN {nation} na ON c_nationkey = n_nationkey", "c_custkey", _in("c_mktsegment", "segment", _SEGMENTS) + _in("n_regionkey", "region", list(range(5)), False) + (("balance<0", "balance", "c_acctbal < 0"),) + _cuts("c_acctbal", "balance", ">=", [0, 3000, 6000])),
    "conversations": Spec(("conversations",), "{conversations}", "conv_id", _in("role", "role", ["system", "user", "assistant"]) + _cuts("turn", "turn", ">=", [2, 4, 6]) + _cuts("length(text)", "chars", ">=", [400, 800]) + (("question", "text", "text LIKE '%?%'"),)),
    "pages": Spec(("pages",), "{pages}", "page_id", (("https", "url", "url LIKE 'https%'"), *((f"/{x}/", "url", f"url LIKE '%/{x}/%'") for x in ("en", "de", "fr", "es")), ("query", "url", "url LIKE '%?%'"), ("fragment", "url", "url LIKE '%#%'"), *((f"<{x}", "html", f"html LIKE '%<{x}%'") for x in ("form", "code", "h2", "footer")))),
    "embeddings": Spec(("embeddings",), "{embeddings}", "vec_id", _in("label", "label", list(range(10)), False) + tuple((f"x{i}>0", "sign", f"embedding[{i}] > 0") for i in range(1, 5))),
    "orders": Spec(("orders",), "{orders}", "o_orderkey", _in("o_orderstatus", "status", ["F", "O", "P"]) + tuple((f"priority<={k}", "priority", f"CAST(substring(o_orderpriority, 1, 1) AS INT) <= {k}") for k in (1, 2, 3, 4)) + _cuts("o_totalprice", "price", ">=", [100000, 200000]) + (("year>=1998", "date", "year(o_orderdate) >= 1998"),)),
}
#: Contexts whose objects are groups of rows.
GROUPED = {"users", "basket_types", "basket_brands", "suppliers", "conversations"}


def mask_sql(spec: Spec) -> str:
    """The row mask as portable SQL."""
    return " + ".join(f"CASE WHEN {p} THEN {1 << (spec.n - i)} ELSE 0 END" for i, (_, _, p) in enumerate(spec.attrs, 1))


def rows_sql(name: str) -> str:
    """(obj, mask) in SQL that DuckDB runs, with {table} names left in braces."""
    spec = SPECS[name]
    if name not in GROUPED:
        return f"SELECT {spec.obj or '0'} AS obj, CAST({mask_sql(spec)} AS BIGINT) AS mask FROM {spec.source}"
    parts = " + ".join(f"max(CASE WHEN {p} THEN {1 << (spec.n - i)} ELSE 0 END)" for i, (_, _, p) in enumerate(spec.attrs, 1))
    return f"SELECT {spec.obj} AS obj, CAST({parts} AS BIGINT) AS mask FROM {spec.source} GROUP BY {spec.obj}"


def context(spark: SparkSession, sf_dir: str, name: str) -> Context:
    spec = SPECS[name]
    sql = rows_sql(name)
    if name == "embeddings":  # SQL arrays start at 1 in the oracle, at 0 here
        for i in range(1, 5):
            sql = sql.replace(f"embedding[{i}]", f"embedding[{i} - 1]")
    frame = spark.sql(sql, **{t: load(spark, sf_dir, t) for t in spec.tables})
    return Context(frame.select(F.col("obj").cast("long").alias("obj"), "mask"), [a for a, _, _ in spec.attrs], [s for _, s, _ in spec.attrs])


def tokens_context(spark: SparkSession, sf_dir: str, top: int = 40) -> Context:
    """Documents by their ``top`` most frequent lower-case tokens (by document frequency, ties by token)."""
    docs = load(spark, sf_dir, "documents")
    words = docs.select(F.col("doc_id").alias("obj"), F.explode(F.array_distinct(F.regexp_extract_all(F.lower("text"), F.lit("([a-z]+)"), F.lit(1)))).alias("token"))
    best = [r[0] for r in words.groupBy("token").count().orderBy(F.desc("count"), "token").limit(top).collect()]
    own = Context.grouped(words.where(F.col("token").isin(best)), "obj", {t: F.col("token") == t for t in best})
    every = docs.select(F.col("doc_id").cast("long").alias("obj"))
    return Context(every.join(own.rows, "obj", "left").select("obj", F.coalesce("mask", F.lit(0).cast("long")).alias("mask")), best)


def wide_lineitem(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The dense wide table: lineitem with its order, customer, nation and part."""
    t = {x: load(spark, sf_dir, x) for x in ("lineitem", "orders", "customer", "nation", "part")}
    return t["lineitem"].join(t["orders"], F.col("l_orderkey") == F.col("o_orderkey")).join(t["customer"], F.col("o_custkey") == F.col("c_custkey")).join(t["nation"], F.col("c_nationkey") == F.col("n_nationkey")).join(t["part"], F.col("l_partkey") == F.col("p_partkey"))


def dense_context(spark: SparkSession, sf_dir: str, negated: bool = True) -> Context:
    """The dense workload as masks: negated brand and nation bits (50 columns near 96 %), or 14 nominal columns cut to frequent values."""
    wide = wide_lineitem(spark, sf_dir)
    if negated:
        preds = {f"brand<>{i}": F.col("p_brand") != f"Brand#{i}" for i in range(1, 26)} | {f"nation<>{i}": F.col("c_nationkey") != i for i in range(25)}
        preds |= {f"month<>{i}": F.month("l_shipdate") != i for i in range(1, 13)}
        return Context.from_predicates(wide, F.lit(0), preds)
    preds = {f"flag={v}": F.col("l_returnflag") == v for v in "ANR"} | {f"status={v}": F.col("l_linestatus") == v for v in "FO"}
    preds |= {f"quantity={k}": F.floor((F.col("l_quantity") - 1) / 10) == k for k in range(5)} | {f"line={k}": F.col("l_linenumber") == k for k in range(1, 8)}
    preds |= {f"ostatus={v}": F.col("o_orderstatus") == v for v in "FOP"} | {f"segment={v}": F.col("c_mktsegment") == v for v in _SEGMENTS}
    preds |= {f"region={k}": F.col("n_regionkey") == k for k in range(5)} | {f"type={v}": F.col("p_type") == v for v in _TYPES}
    preds |= {f"size={k}": F.floor((F.col("p_size") - 1) / 10) == k for k in range(5)} | {f"priority={k}": F.substring("o_orderpriority", 1, 1) == str(k) for k in range(1, 6)}
    return Context.from_predicates(wide, F.lit(0), preds)
