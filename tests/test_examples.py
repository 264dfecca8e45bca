"""Worked examples, and every method against every other and brute force."""

import random

import pytest
from pyspark.sql import functions as F

from latticework.functions import bits
from latticework.operators import concepts as C
from latticework.operators import derive as V
from latticework.operators import diagram as D
from latticework.operators import itemsets as I
from latticework.operators import keysets as K
from latticework.operators import lattice as G
from latticework.operators import lectic as L
from latticework.operators import rules as R
from latticework.operators import scaling as S
from latticework.operators.context import Context
from latticework.plans.fixtures import example


def rows(df, *cols):
    return sorted(tuple(r) for r in (df.select(*cols) if cols else df).collect())


def brute(patterns, n):
    """Concepts by closing every attribute set."""
    full, out = (1 << n) - 1, {}
    for s in range(1 << n):
        own = [m for m in patterns if m & s == s]
        c = full
        for m in own:
            c &= m
        out[c] = len([m for m in patterns if m & c == c])
    return sorted(out.items())


@pytest.mark.parametrize(("name", "intents", "keys", "weighed", "edges", "stem"), [("toy", 6, 9, 10, 7, 3), ("ten", 12, 14, 19, 18, 5), ("planets", 12, 21, 31, 18, 10)])
def test_golden_counts(spark, name, intents, keys, weighed, edges, stem):
    ctx = example(spark, name)
    mined = K.mine_keys(ctx)
    assert mined.intents.count() == intents
    assert mined.keys.count() == keys
    assert mined.trace.agg(F.sum("weighed")).first()[0] == weighed
    cpt = C.intersection_fixpoint(ctx)
    assert G.cover_edges(ctx, cpt).count() == edges
    assert R.stem_basis(ctx).count() == stem
    assert rows(R.stem_basis(ctx)) == rows(R.stem_basis(ctx, method="levelwise"))


def test_passes_of_the_toy(spark):
    ctx = example(spark, "toy")
    assert K.mine_keys(ctx).trace.where("weighed > 0").count() == 2
    assert I.frequent_itemsets(ctx, 0)[1].count() >= 3


def test_rules_of_the_ten(spark):
    ctx = example(spark, "ten")
    sets, _ = I.frequent_itemsets(ctx, 0.2)
    assert sets.count() == 15
    found = R.all_rules(ctx, sets, 0.5)
    assert found.count() == 21 and R.exact_rules(found).count() == 5
    cpt = K.iceberg(ctx, 0.2)
    edges = G.cover_edges(ctx, cpt)
    assert R.neighbour_basis(ctx, edges, 0.2, 0.5).count() == 11
    assert R.neighbour_basis(ctx, edges, 0.2, 0.5, include_empty_premise=True).count() == 14


@pytest.mark.parametrize("seed", range(4))
def test_methods_agree_on_random_contexts(spark, seed):
    rng = random.Random(seed)
    n, m = rng.randint(2, 5), rng.randint(0, 8)
    patterns = [rng.randrange(1 << n) for _ in range(m)]
    ctx = Context(spark.createDataFrame([(i, p) for i, p in enumerate(patterns)], "obj long, mask long"), [f"a{i}" for i in range(n)])
    want = brute(patterns, n)
    for found in (C.intersection_fixpoint(ctx), L.lectic_enumerate(ctx), L.lectic_frontier(ctx), K.mine_keys(ctx).intents):
        assert rows(found, "intent", "support_cnt") == want
    least = 0.3
    t = ctx.threshold(least)
    ice = [(c, k) for c, k in want if k >= t]
    assert rows(K.mine_keys(ctx, least).intents, "intent", "support_cnt") == ice
    assert rows(L.lectic_enumerate(ctx, least), "intent", "support_cnt") == ice


def test_scales_have_their_shapes(spark):
    v = [1, 2, 3, 4]
    assert S.check_scale(spark, S.nominal(v), v)["concepts"] == 6
    found = S.check_scale(spark, S.ordinal(v), v)
    assert (found["concepts"], found["chain"]) == (4, 1)
    assert S.check_scale(spark, S.interordinal(v), v)["concepts"] == 11
    assert S.check_scale(spark, S.dichotomic(), [1, 0])["concepts"] == 4
    assert C.intersection_fixpoint(example(spark, "colours")).count() == 8


def test_laws_and_embedding(spark):
    ctx = example(spark, "planets")
    assert V.check_galois(ctx, V.all_sets(ctx)).agg(F.sum("violations")).first()[0] == 0
    cpt = C.intersection_fixpoint(ctx)
    assert D.check_sup_preserving(ctx, cpt, list("sml"), list("nfyx")).first()[0] == 0


def test_lectic_columns(spark):
    df = spark.createDataFrame([(0b0100, 0b0110)], "a long, b long")
    assert df.select(bits.lectic_less_at(F.col("a"), F.col("b"), 3, 4)).first()[0]
    assert df.select(bits.oplus(F.col("b"), 4, 4)).first()[0] == 0b0111


def test_incremental_equals_batch(spark):
    ctx = example(spark, "ten")
    old = Context(ctx.rows.where("obj < 5"), ctx.attrs)
    fresh = ctx.rows.where("obj >= 5").groupBy("mask").agg(F.count(F.lit(1)).alias("weight"))
    assert rows(C.insert_objects(C.intersection_fixpoint(old), fresh, ctx.full), "intent", "support_cnt") == rows(C.intersection_fixpoint(ctx), "intent", "support_cnt")


def test_exploration_finds_the_stem_basis(spark):
    ctx = example(spark, "planets")
    start = Context(ctx.rows.where("obj < 2"), ctx.attrs)
    assert rows(R.Exploration(start, ctx).run(), "premise", "closure") == rows(R.stem_basis(ctx), "premise", "closure")


def test_stream_state_equals_batch(spark, tmp_path):
    from latticework.streaming.contexts import maintain

    ctx = example(spark, "ten")
    for part in range(2):
        ctx.rows.where(f"obj % 2 = {part}").coalesce(1).write.parquet(str(tmp_path / "in" / f"p{part}"))
    stream = spark.readStream.schema("obj long, mask long").option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).parquet(str(tmp_path / "in"))
    query = maintain(stream, ctx.full, str(tmp_path / "state"), str(tmp_path / "check"))
    query.awaitTermination()
    last = max(int(p.name) for p in (tmp_path / "state").iterdir() if p.name.isdigit())
    assert rows(spark.read.parquet(str(tmp_path / "state" / str(last))), "intent", "support_cnt") == rows(C.intersection_fixpoint(ctx), "intent", "support_cnt")


def test_ways_of_the_containment_join_agree(spark):
    from latticework.plans.planner import containment_join

    ctx = example(spark, "ten")
    sets = V.all_sets(ctx).withColumn("tag", F.col("mask") % 3)
    found = [rows(containment_join(ctx.patterns, sets, ctx.n, way), "mask", "row", "weight", "tag") for way in ("broadcast patterns", "broadcast sets", "anchor")]
    assert found[0] == found[1] == found[2] and found[0]
    assert rows(K.mine_keys(ctx, 0.2, strategy="anchor").keys) == rows(K.mine_keys(ctx, 0.2).keys)


def test_levels_beyond_the_local_bound_are_staged(spark, monkeypatch):
    from latticework.plans import staging

    ctx = example(spark, "planets")
    local = K.mine_keys(ctx)
    want, trace = rows(local.keys), rows(local.trace)
    monkeypatch.setattr(staging, "LOCAL_ROWS", 0)
    staged = K.mine_keys(ctx)
    assert rows(staged.keys) == want and rows(staged.trace) == trace
