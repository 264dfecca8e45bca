"""Planted violations for every checker, and functions that no query runs."""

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
from latticework.operators import measures as Q
from latticework.operators import rules as R
from latticework.operators import scaling as S
from latticework.operators import wide as W
from latticework.operators.context import Context
from latticework.plans.fixtures import example
from latticework.plans.planner import containment_join
from latticework.sources import sqlsurface
from latticework.sources import tables as T


def rows(df, *cols):
    return sorted(tuple(r) for r in (df.select(*cols) if cols else df).collect())


def random_context(spark, seed, n=5, m=9):
    rng = random.Random(seed)
    masks = [rng.randrange(1 << n) for _ in range(m)]
    return Context(spark.createDataFrame(list(enumerate(masks)), "obj long, mask long"), [f"a{i}" for i in range(n)]), masks


def test_planted_violations_are_found(spark):
    ctx = example(spark, "planets")
    cpt = C.intersection_fixpoint(ctx)
    edges = G.cover_edges(ctx, cpt)
    inner = cpt.where(f"intent <> {ctx.full}").orderBy(F.desc("support_cnt"), "intent").limit(1)
    assert dict(rows(G.check_lattice(ctx, cpt.join(inner, "intent", "left_anti"))))["supremum missing"] > 0
    assert dict(rows(G.check_lattice(ctx, cpt.where(f"intent <> {ctx.full}"))))["bottom missing"] == 1
    unlabelled = G.labels(ctx, cpt).withColumn("attr_labels", F.array().cast("array<int>")).withColumn("own_objects", F.lit(0).cast("long"))
    found = dict(rows(G.check_diagram(ctx, cpt, edges, unlabelled)))
    assert found["one upper neighbour but no attribute label"] > 0 and found["one lower neighbour but no object label"] > 0
    assert D.check_sup_preserving(ctx, cpt, list("sm"), list("nf")).first()[0] > 0  # views that lose attributes
    triples = spark.createDataFrame([(1, "m", "a"), (1, "m", "b"), (2, "m", "a")], "g long, m string, w string")
    assert rows(S.check_functional(triples)) == [(1, "m", 2)]
    rules = R.all_rules(ctx, I.frequent_itemsets(ctx, 0.1)[0], 0.3)
    assert {v for _, v in rows(R.check_rule_laws(ctx, rules, edges))} == {0}
    wrong = V.close_many(ctx, V.all_sets(ctx)).select("mask", (F.col("support_cnt") + F.col("mask") % 3).alias("support_cnt"))
    broken = dict(rows(R.check_rule_laws(ctx, rules, edges, wrong)))
    assert broken["closed sides keep support and confidence"] and broken["support depends on the union alone"] and broken["confidences multiply along chains of intents"]


def test_bases_are_minimal_and_whole(spark):
    ctx = example(spark, "planets")
    stem = [(r["premise"], r["closure"]) for r in R.stem_basis(ctx).collect()]
    assert R.spare_implications(stem) == [] and R.spare_implications([*stem, (0b1100000, ctx.full)])
    closed = {r["mask"]: r["closure"] for r in V.close_many(ctx, V.all_sets(ctx)).collect()}
    assert all(R.close_under(stem, m) == c for m, c in closed.items())
    assert rows(R.close_by_rules(R.stem_basis(ctx).select("premise", "closure"), V.all_sets(ctx), ctx.n)) == sorted(closed.items())
    assert R.equivalent(stem, [(m, c) for m, c in closed.items()]) and not R.equivalent(stem, stem[1:])
    edges = G.cover_edges(ctx, C.intersection_fixpoint(ctx))
    assert R.spare_rules(edges).isEmpty()


@pytest.mark.parametrize("seed", range(3))
def test_columns_by_definition(spark, seed):
    ctx, masks = random_context(spark, seed)
    masks = sorted(set(masks))
    extent = lambda i: frozenset(m for m in masks if m >> (ctx.n - i) & 1)
    own = {i: extent(i) for i in range(1, ctx.n + 1)}
    for mode in ("lattice", "pairwise"):
        for r in ctx.irreducible(mode).collect():
            others = [e for i, e in own.items() if i != r["attr"] and e >= own[r["attr"]] and (mode == "pairwise" or e != own[r["attr"]])]
            if mode == "lattice":
                want = frozenset(masks).intersection(*others) != own[r["attr"]]
            else:
                want = not any(a & b == own[r["attr"]] for a in others for b in others)
            assert r["irreducible"] == want
    _, keeper = ctx.clarify()
    assert all(own[int(a[1:]) + 1] == own[int(k[1:]) + 1] for a, k in keeper.items()) and len(set(keeper.values())) == len(set(own.values()))
    sweep = rows(C.subset_sweep(ctx, "objects"))
    assert sweep == rows(C.subset_sweep(ctx)) == rows(C.insert_attributes(ctx.restrict(ctx.attrs[:2]), ctx))


def test_ways_of_meeting_rows(spark):
    ctx, _ = random_context(spark, 7, 6, 12)
    sets = V.all_sets(ctx)
    want = rows(containment_join(ctx.patterns, sets, ctx.n, "broadcast"), "mask", "row", "weight")
    for way in ("anchor", "pairs", "subsets"):
        assert rows(containment_join(ctx.patterns, sets, ctx.n, way), "mask", "row", "weight") == want
    with pytest.raises(ValueError):
        containment_join(ctx.patterns, sets, ctx.n, "other")


def test_symmetries_and_fallback(spark, monkeypatch):
    ctx = example(spark, "colours")
    every = [r[0] for r in L.lectic_enumerate(ctx).collect()]
    turn, turn2 = [2, 3, 1], [3, 1, 2]
    image = lambda m, p: sum(1 << (3 - p[i - 1]) for i in (1, 2, 3) if m >> (3 - i) & 1)
    want = sorted(m for m in every if m <= min(image(m, turn), image(m, turn2)))
    assert sorted(r[0] for r in L.lectic_enumerate(ctx, symmetries=[turn, turn2]).collect()) == want
    monkeypatch.setattr(L, "MOST_PATTERNS", 1)
    assert sorted(r[0] for r in L.lectic_enumerate(ctx).collect()) == sorted(every)
    assert sorted(r[0] for r in L.lectic_enumerate(ctx, symmetries=[turn, turn2]).collect()) == want


def test_wide_reports_equal_masks(spark):
    ctx, _ = random_context(spark, 4, 6, 20)
    arrays = ctx.rows.select(F.transform(bits.to_items(F.col("mask"), ctx.n), lambda a: a.cast("long")).alias("items"), "obj")
    least = ctx.threshold(0.2)
    dense = I.dense_itemsets(arrays, "items", ctx.n_objects, least)
    sparse = I.wide_itemsets(arrays.select("obj", F.explode("items").alias("i")), "obj", "i", least)
    plain = I.frequent_itemsets(ctx, 0.2)[0].select(F.transform(bits.to_items(F.col("mask"), ctx.n), lambda a: a.cast("long")).alias("items"), "support_cnt")
    key = lambda df: sorted((tuple(r[0]), r[1]) for r in df.collect())
    assert key(dense) == key(sparse) == key(plain)
    assert rows(W.basis_report(dense, ctx.n_objects, 0.2, [0.9, 0.5])) == rows(Q.basis_report(ctx, 0.2, [0.9, 0.5]))


def test_files_and_catalogue(spark, tmp_path):
    ctx = example(spark, "planets")
    T.write_grid(ctx, str(tmp_path / "grid"))
    back = T.read_grid(spark, str(tmp_path / "grid"))
    assert back.attrs == ctx.attrs and rows(back.rows) == rows(ctx.rows)
    assert rows(Context.from_incidence(T.incidence(ctx).withColumn("attr", F.format_string("%02d", "attr")), "obj", "attr").rows) == rows(ctx.rows)
    cpt = C.intersection_fixpoint(ctx)
    edges = G.cover_edges(ctx, cpt)
    D.write_diagram(ctx, cpt, edges, str(tmp_path / "dot"), "dot")
    lines = [x for f in (tmp_path / "dot").glob("part-*") for x in f.read_text().splitlines()]
    assert lines[0] == "digraph lattice {" and lines[-1] == "}" and len(lines) == edges.count() + 2
    D.write_diagram(ctx, cpt, edges, str(tmp_path / "json"))
    assert spark.read.json(str(tmp_path / "json")).count() == cpt.count() + edges.count()
    df = spark.createDataFrame([(1, 5.0), (2, 15.0), (3, None)], "obj long, v double")
    T.save(df, str(tmp_path / "p"))
    df.write.option("header", True).csv(str(tmp_path / "csv"))
    df.write.json(str(tmp_path / "js"))
    assert rows(T.load_csv(spark, str(tmp_path / "csv"), "obj long, v double").where("v > 9")) == rows(T.load_json(spark, str(tmp_path / "js"), "obj long, v double").where("v > 9")) == [(2, 15.0)]
    cat = S.ScaleCatalog()
    cat.add("low", S.ordinal([10], "le"))
    cat.add("high", S.ordinal([10], "ge"))
    cat.bind("v low", "low", "v")
    cat.bind("v high", "high", "v")
    cat.schema("both", "t", ["v low", "v high"])
    cat.save(spark, str(tmp_path / "cat"))
    both = S.ScaleCatalog.load(spark, str(tmp_path / "cat")).context("both", df, "obj")
    assert both.n == 2 and rows(both.rows) == [(1, 2), (2, 1), (3, 0)]
    assert S.cuts_from(df, "v", "width", 2) == [10.0] and S.cuts_from(df, "v", "distinct", 2) == [5.0, 15.0]
    with pytest.raises(ValueError):
        S.cuts_from(df, "v", "distinct", 1)


def test_scale_shapes(spark):
    v = [1, 2, 3, 4]
    shape = lambda scale: {k for k, x in S.check_scale(spark, scale, v).items() if x and k != "concepts"}
    assert shape(S.nominal(v)) == {"partition"} and shape(S.ordinal(v)) == {"chain"}
    assert "intervals" in shape(S.interordinal(v)) and "ranked_halves" in shape(S.biordinal([1, 2], [3, 4]))
    assert "complement" in {k for k, x in S.check_scale(spark, S.dichotomic(), [1, 0]).items() if x}


def test_weights_views_sketches_and_sql(spark):
    ctx = example(spark, "ten")
    ctx.rows = ctx.rows.withColumn("w", F.lit(2))
    assert rows(K.mine_keys(ctx, 0, "w").intents.selectExpr("intent", "support_cnt div 2")) == rows(K.mine_keys(ctx).intents)
    with pytest.raises(ValueError):
        K.mine_keys(ctx, 0, F.col("w") - 2)
    assert [c.attrs for c in D.split_views(ctx, ["e", "p"], ["p", "c"])] == [["e", "p"], ["p", "c"]]
    seen = Q.sketch_patterns(ctx).first()
    assert seen["patterns_estimate"] == ctx.n_patterns == Q.estimate_patterns(ctx).first()[0] and len(seen["commonest"]) == 5
    meets = dict(rows(Q.meets_of(ctx)))
    assert meets["intersection method"] < meets["lectic enumerator"]
    a, b = C.intersection_fixpoint(ctx), K.iceberg(ctx, 0.3)
    assert G.common(a, b).count() == b.count() and G.union(a, b).count() == a.count()
    sqlsurface.register(spark)
    sqlsurface.register_context(ctx, "ten")
    assert rows(spark.sql("SELECT subset FROM lower_covers(6)")) == [(2,), (4,)] and rows(spark.sql("SELECT subset FROM subsets(7, 2)")) == [(3,), (5,), (6,)]
    assert spark.sql("SELECT closure_of_ten(16) AS c").first()[0] == V.close(ctx, 16)


def test_nested_readings(spark):
    ctx = example(spark, "planets")
    outer, inner = list("sml"), list("nfyx")
    nested = D.nested_view(ctx, outer, inner)
    closed = {r["mask"]: r["closure"] for r in V.close_many(ctx, V.all_sets(ctx)).collect()}
    found = D.reading_rules(ctx, nested, outer, inner).collect()
    assert {r["kind"] for r in found} == {"outer", "inner", "mixed"}
    assert all(closed[r["premise"]] & r["conclusion"] == r["conclusion"] for r in found)
    own = Context(ctx.rows.select("obj", F.col("mask").bitwiseAND(F.lit(D.part_mask(ctx, outer))).alias("mask")), ctx.attrs)
    lines = D.outer_line_kind(G.cover_edges(own, C.intersection_fixpoint(own)), nested)
    assert all(isinstance(r["every_pair"], bool) for r in lines.collect())
    assert D.nested_view(ctx, outer, inner, 0.3).agg(F.min("support_cnt")).first()[0] >= ctx.threshold(0.3)


def test_deduplication_drops_late_rows(spark, tmp_path):
    from latticework.streaming import contexts as X

    make = lambda ids, hour: spark.sql(f"SELECT CAST(id AS BIGINT) AS event_id, TIMESTAMP'2024-01-0{1 + hour // 24} {hour % 24:02d}:00:00' AS ts, 1L AS user_id, 'view' AS event_type FROM (SELECT explode(array({ids})) AS id)")
    for i, df in enumerate((make("1, 2, 2", 1), make("2, 3", 30), make("5", 31), make("4", 2))):
        df.coalesce(1).write.parquet(str(tmp_path / "in" / str(i)))
    stream = spark.readStream.schema(make("1", 1).schema).option("maxFilesPerTrigger", 1).option("recursiveFileLookup", True).option("latestFirst", False).parquet(str(tmp_path / "in"))
    X.windowed_context(stream, ["view"], "1 hour").writeStream.outputMode("append").format("parquet").option("path", str(tmp_path / "out")).option("checkpointLocation", str(tmp_path / "c")).trigger(availableNow=True).start().awaitTermination()
    starts = sorted(str(r["start"]) for r in spark.read.parquet(str(tmp_path / "out")).collect())
    assert starts == ["2024-01-01 01:00:00"]  # the row of 02:00 came after the watermark had passed it
