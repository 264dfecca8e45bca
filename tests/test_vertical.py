"""Frequent sets of wide rows by bit columns, against brute force and FP-growth."""

import itertools
import random

from pyspark.sql import functions as F

from latticework.operators import itemsets as I
from latticework.operators import vertical as B
from latticework.plans import extended as X


def test_bit_columns_of_weighed_and_odd_rows(spark, monkeypatch):
    rng = random.Random(3)
    made = [([x for x in range(24, 0, -1) if rng.random() < 0.9] + [1000 + i], rng.randint(1, 5)) for i in range(150)]
    made += [([7, 7, None, 9], 3), ([], 2), (None, 1), ([5], 0)]
    df = spark.createDataFrame(made, "items array<long>, w long")
    total, least = sum(w for _, w in made), 310
    sets, brute = [(set(r or []), w) for r, w in made], {}
    for k in (1, 2, 3):
        for s in itertools.combinations(range(1, 25), k):
            n = sum(w for r, w in sets if set(s) <= r)
            brute |= {s: n} if n >= least else {}
    key = lambda d: sorted((tuple(r["items"]), r["support_cnt"]) for r in d.collect())
    monkeypatch.setattr(B, "CHUNK", 64)
    columns = B.bit_columns(df, "items", "w")
    assert B.n_rows(columns) == total and columns.count() >= 3
    found = [(s, n) for s, n in key(I.dense_itemsets(df, "items", total, least, "w", columns)) if len(s) <= 3]
    assert found == sorted(brute.items()) and len({len(s) for s, _ in found}) == 3
    assert key(B.frequent_sets(B.bit_columns(df.limit(0), "items", "w"), 1)) == []
    few = df.selectExpr("filter(items, x -> x < 12) AS items", "w")
    plain = key(I.dense_itemsets(few, "items", total, 200, "w"))
    monkeypatch.setattr(B, "MOST_CANDIDATES", 5)
    assert B.frequent_sets(B.bit_columns(few, "items", "w"), 200) is None
    assert key(I.dense_itemsets(few, "items", total, 200, "w")) == plain


def test_wide_baskets_merge_equal_lines(spark):
    sf = "/root/testdata/sf0.001"
    lines = X.wide_lineitem(spark, sf)
    merged = X.negated_baskets(spark, sf)
    assert merged.columns == ["items", "weight"] and merged.count() <= lines.count() == merged.agg(F.sum("weight")).first()[0]
    own = lines.select(*(F.count_if(F.expr(p)).alias(str(i)) for i, (_, p) in enumerate(X.NEGATED))).first().asDict()
    counts = {str(r["i"]): r["n"] for r in merged.select(F.explode("items").alias("i"), "weight").where("i is not null").groupBy("i").agg(F.sum("weight").alias("n")).collect()}
    assert counts == own


def test_nominal_items_tell_every_value(spark):
    sf = "/root/testdata/sf0.001"
    lines = X.wide_lineitem(spark, sf)
    made = X.nominal_baskets(spark, sf)
    assert made.columns == ["items", "weight"] and made.agg(F.sum("weight")).first()[0] == lines.count()
    want = sorted(n for v in X.NOMINAL.values() for (n,) in lines.groupBy(F.expr(v)).count().select("count").collect())
    found = B.bit_columns(made, "items", "weight").select(F.explode(F.arrays_zip("items", "counts")).alias("x")).groupBy("x.items").agg(F.sum("x.counts").alias("n"))
    assert sorted(r["n"] for r in found.collect()) == want
