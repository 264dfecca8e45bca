"""The corpus operators against brute force, exact round trips and edge cases."""

import hashlib
import random
import re
from collections import Counter

import numpy as np
import pytest
from pyspark.sql import functions as F

from latticework.llm import chat_format, components, decontaminate, html_extract, pii, quality, simhash, sos_packing, substring_dedup, token_packing, toxicity
from latticework.llm.common import Rolling
from latticework.llm.tokens import default_path, encoder

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long, _raw string"
WORDS = "the of and to alpha beta gamma delta idiot x1 %%% ÉTÉ 42".split()


def corpus(spark, seed=0, n=60):
    rng = random.Random(seed)
    rows = [(None, "no id here " * 9, "en", "s", 1, "r"), (7, None, None, None, None, None), (8, "", "en", "s", 0, "r"), (9, " \n\t", "xx", "s", 3, "r"), (10, "word " * 4000, "en", "s", 1, "r")]
    shared = [" ".join(rng.choice(WORDS) + str(rng.randint(0, 50)) for _ in range(30)) for _ in range(3)]
    for i in range(20, 20 + n):
        own = " ".join(rng.choice(WORDS) + str(rng.randint(0, 999)) for _ in range(rng.randint(0, 80)))
        text = own if rng.random() < 0.5 else own + "\n" + rng.choice(shared) + " " + own[:40]
        rows.append((i, text, "en", "s", len(text), "r"))
    rows += [rows[20], rows[21]]
    return spark.createDataFrame(rows, SCHEMA)


def empty(spark):
    return spark.createDataFrame([], SCHEMA)


def test_substring_dedup_equals_brute_force(spark):
    docs = corpus(spark)
    got = {(r["doc_id"]): tuple(r)[1:] for r in substring_dedup.digest(substring_dedup.remove_repeats(docs, chunk_bytes=2000)).collect() if r["doc_id"] is not None}
    rows = sorted({(r["doc_id"], r["text"]) for r in docs.collect() if r["doc_id"] is not None})
    first = {}
    for d, t in rows:
        w = (t or "").encode().split()
        for i in range(len(w) - 19):
            first.setdefault(tuple(w[i : i + 20]), (d, i))
    for d, t in rows:
        w = (t or "").encode().split()
        gone = [False] * len(w)
        for i in range(len(w) - 19):
            if first[tuple(w[i : i + 20])] < (d, i):
                gone[i : i + 20] = [True] * 20
        kept = [x for x, g in zip(w, gone, strict=True) if not g]
        assert got[d] == (len(w), len(w) - len(kept), hashlib.sha256(b" ".join(kept)).hexdigest())
    assert substring_dedup.remove_repeats(empty(spark)).count() == 0


def test_encoder_equals_tokenizers():
    from tokenizers import Tokenizer

    whole, own = Tokenizer.from_file(default_path()), encoder()
    for t in ["Hello, WORLD's 42nd!", "élève Straße ñandú İstanbul ΑΣ", "á  x\x1cy", "<|endoftext|> z", "日本語 123%%%", "x" * 300, "don't we'll", ""]:
        assert np.frombuffer(own(t.encode()), "<u2").tolist() == whole.encode(t, add_special_tokens=False).ids


def test_packings_are_whole_and_tight(spark):
    docs = corpus(spark)
    rows = sos_packing.pack(docs).collect()
    total = sum(r["length"] for r in rows)
    bins = {}
    for r in rows:
        bins.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for parts in bins.values():
        at = 0
        for o, n in sorted(parts):
            assert o == at
            at += n
        assert at <= 2048
    assert len(bins) <= -(-total // 2048) + 1
    pieces = {}
    for r in token_packing.pack_rows(docs).collect():
        ids, cu = np.frombuffer(r["token_ids"], "<u2"), r["cu_seqlens"]
        assert len(ids) == 2048 and cu[-1] == r["n_tokens"]
        assert np.frombuffer(r["position_ids"], "<u2")[cu[:-1]].max(initial=0) == 0
        for d, p, a, b in zip(r["doc_ids"], r["pieces"], cu[:-1], cu[1:], strict=True):
            pieces.setdefault(d, {})[p] = ids[a:b].tolist()
    own = encoder()
    for r in docs.where("doc_id is not null").collect():
        want = np.frombuffer(own((r["text"] or "").encode()), "<u2").tolist() + [0]
        assert [x for p in sorted(pieces[r["doc_id"]]) for x in pieces[r["doc_id"]][p]] == want
    assert sos_packing.pack(empty(spark)).count() == 0 and token_packing.pack_rows(empty(spark)).count() == 0


@pytest.mark.parametrize("seed", range(3))
def test_packers_place_every_piece(seed):
    rng = np.random.default_rng(seed)
    lengths = rng.integers(1, 65, 500)
    for pack in (token_packing.best_fit_decreasing, lambda x, c: sos_packing.sum_of_squares(x, c)):
        row, offset = pack(lengths, 64)
        for r in range(row.max() + 1):
            own = np.flatnonzero(row == r)
            own = own[np.argsort(offset[own])]
            assert (offset[own] == np.r_[0, np.cumsum(lengths[own])[:-1]]).all() and lengths[own].sum() <= 64


def edit_distance(p, t):
    prev = [0] * (len(t) + 1)
    for i, c in enumerate(p, 1):
        cur = [i]
        for j, x in enumerate(t, 1):
            cur.append(min(prev[j - 1] + (c != x), prev[j] + 1, cur[j - 1] + 1))
        prev = cur
    return min(prev)


def test_decontamination_equals_brute_force():
    rng = random.Random(5)
    text = lambda n: " ".join("".join(rng.choice("abcdefgh ") for _ in range(n)).split())
    for _ in range(25):
        items = [text(rng.randint(30, 120)) for _ in range(3)]
        index = decontaminate.Index([(i, x.encode()) for i, x in enumerate(items)])
        docs = []
        for _ in range(5):
            own = list(rng.choice(items))
            for _ in range(rng.randint(0, len(own) // 8)):
                own[rng.randrange(len(own))] = rng.choice(["", "x", "ab"])
            docs.append(text(rng.randint(0, 150)) + "".join(own) + text(30))
        found = {(d, i): e for d, i, _, _, e in decontaminate._found(index, Rolling(0x9E3779B97F4A7C15), [d.encode() for d in docs])}
        for d, t in enumerate(docs):
            for i, x in enumerate(items):
                e = edit_distance(x, " ".join(t.split()))
                assert ((d, i) in found) == (e <= decontaminate.budget(len(x)))


def test_decontamination_frames(spark):
    item = "a long benchmark question about rivers and the towns that lie on them"
    bench = spark.createDataFrame([(1, item, "x"), (2, None, "x"), (3, "tiny", "x")], "item_id long, text string, _raw string")
    docs = spark.createDataFrame([(1, f"before {item.upper()} after", "en", "s", 1, "r"), (2, "clean", "en", "s", 1, "r"), (3, None, None, None, None, None)], SCHEMA)
    assert [(r["doc_id"], r["item_id"], r["edits"]) for r in decontaminate.matches(docs, bench).collect()] == [(1, 1, 0)]
    left = decontaminate.drop_matches(docs, bench)
    assert sorted(r["doc_id"] for r in left.collect()) == [2, 3] and left.columns == docs.columns
    assert decontaminate.matches(empty(spark), bench).count() == 0 and decontaminate.matches(docs, bench.limit(0)).count() == 0


def flipped(base, rng):
    return base ^ (1 << rng.randrange(64)) ^ ((1 << rng.randrange(64)) if rng.random() < 0.5 else 0)


@pytest.mark.parametrize(("hot", "lone"), [(20_000, components.LONE), (5, 0)])
def test_simhash_links_equal_brute_force(spark, hot, lone):
    rng = random.Random(1)
    fps = {rng.getrandbits(64) for _ in range(200)}
    grow = [rng.getrandbits(64)]
    for _ in range(60):
        grow.append(flipped(rng.choice(grow), rng))
    fps = sorted(fps | set(grow) | {flipped(x, rng) for x in list(fps)[:80]})
    signed = [x - (1 << 64) if x >> 63 else x for x in fps]
    distinct = spark.createDataFrame([(f, i) for i, f in enumerate(signed)], "fp long, vertex long")
    got = {r["vertex"]: r["component"] for r in components.components(simhash.links(distinct, hot), lone).collect()}
    label = list(range(len(fps)))
    changed = True
    while changed:
        changed = False
        for i in range(len(fps)):
            for j in range(i):
                if (fps[i] ^ fps[j]).bit_count() <= 2 and label[i] != label[j]:
                    label[i] = label[j] = min(label[i], label[j])
                    changed = True
    assert [got.get(i, i) for i in range(len(fps))] == label


def test_links_of_a_large_group():
    rng = random.Random(2)
    base = rng.getrandbits(64)
    fps = np.array(sorted({flipped(base, rng) for _ in range(4000)} | {rng.getrandbits(64) for _ in range(1000)}), np.uint64)
    a, b = simhash.links_within(fps)
    assert len(a) >= sum(1 for f in fps.tolist() if (f ^ base).bit_count() <= 1) - 1


def test_simhash_rows(spark):
    docs = corpus(spark)
    out = simhash.digest(simhash.near_duplicates(docs)).collect()
    assert len(out) == docs.count()
    by = {r["doc_id"]: r for r in out}
    assert by[7]["fingerprint"] == "0" * 16 and by[7]["component_id"] == 7 and by[8]["component_id"] == 7
    assert simhash.keep_one(docs).where("doc_id in (7, 8, 9)").count() == 1
    assert simhash.near_duplicates(empty(spark)).count() == 0


def edited(rng, text, n):
    words = text.split()
    for at in rng.sample(range(len(words)), n):
        words[at] = f"edit{rng.randint(0, 9999)}"
    return " ".join(words)


def test_keep_one_by_similarity(spark):
    """Components of 5-word Jaccard >= 0.8 against all pairs; most links are beyond two bits."""
    rng = random.Random(5)
    shared = " ".join(f"s{rng.randint(0, 99)}" for _ in range(60))
    rows = []
    for _ in range(12):
        base = shared + " " + " ".join(rng.choice(WORDS) + str(rng.randint(0, 999)) for _ in range(rng.randint(0, 200)))
        rows += [edited(rng, base, rng.choice([0, 1, 2, 3, 5, 9])) for _ in range(8)]
    rows += ["a b", "A  b", "b a", "", " ", "one two three four five six"]
    rng.shuffle(rows)
    sets = []
    for text in rows:
        w = text.lower().split()
        sets.append({" ".join(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set())
    near = lambda a, b: not a | b or len(a & b) / len(a | b) >= 0.8
    least = list(range(len(rows)))
    pairs = [(i, j) for j in range(len(rows)) for i in range(j) if near(sets[i], sets[j])]
    for _ in rows:
        for i, j in pairs:
            least[i] = least[j] = min(least[i], least[j])
    assert sum(bin(simhash.fingerprint(rows[i].encode()) ^ simhash.fingerprint(rows[j].encode())).count("1") > 2 for i, j in pairs) > len(pairs) / 3
    docs = spark.createDataFrame([(i, t, None, None, None, None) for i, t in enumerate(rows)], SCHEMA)
    assert sorted(r[0] for r in simhash.keep_one(docs).select("doc_id").collect()) == sorted(set(least))


def test_keep_one_by_row(spark):
    """Rows of one id with unlike texts are judged apart; equal and similar ones stay once."""
    base = " ".join(f"w{i}" for i in range(100))
    own = "another text of some seven own words"
    texts = [(1, base), (2, base + " more"), (2, own), (2, own), (3, "x y z"), (3, "p q r"), (None, base)]
    docs = spark.createDataFrame([(i, t, None, None, None, None) for i, t in texts], SCHEMA)
    got = [(r["doc_id"], r["text"]) for r in simhash.keep_one(docs).select("doc_id", "text").collect()]
    assert sorted(got, key=str) == sorted([(1, base), (2, own), (3, "x y z"), (3, "p q r"), (None, base)], key=str)


def test_quality_base_counts(spark):
    docs = corpus(spark)
    got = {r["doc_id"]: r for r in quality.assess(docs).collect()}
    for r in docs.where("doc_id is not null").collect():
        t = r["text"] or ""
        w = re.findall(r"[^\x20\x09-\x0D]+", t)
        c = Counter(tuple(w[i : i + 8]) for i in range(len(w) - 7))
        m = [False] * len(w)
        for i in range(len(w) - 7):
            if c[tuple(w[i : i + 8])] > 1:
                m[i : i + 8] = [True] * 8
        lines = [x for x in t.split("\n") if x.split()]
        x = got[r["doc_id"]]
        assert (x["n_words"], x["word_chars"], x["n_symbols"], x["n_dup_lines"], x["n_repeat_words"]) == (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), sum(m))
        assert x["base_failed"] == (len(w) < 20 or 100 * sum(m) > 30 * len(w))
    kept = quality.keep_good(docs)
    assert kept.columns == docs.columns and quality.keep_good(empty(spark)).count() == 0


def test_js_distance():
    p = np.array([[1.0, 0.0], [1.0, 1.0]])
    assert np.allclose(quality.js_distance(p, np.array([[0.0, 1.0], [1.0, 1.0]])), [[1.0, np.sqrt(0.311278)], [np.sqrt(0.311278), 0.0]], atol=1e-5)


def test_pseudonyms_keep_formats(spark):
    values = ["mail an.na42@host.example.org now", "card 4111 1111 1111 1111.", "no card 4111111111111112", "ip 10.0.255.7, twice 10.0.255.7", "bad 300.1.1.1", "+1 (017) 555-7713", "born 1987-02-28 not 1987-02-31", "key 24be64439e3e49cf46b2d7c90f3602a3d0b907ff", "", None, "plain 12"]
    docs = spark.createDataFrame([(i, v, "en", "s", 1, "r") for i, v in enumerate(values)], SCHEMA)
    out = [r["text"] for r in pii.pseudonymise(docs, "k").orderBy("doc_id").collect()]
    assert out[2] == values[2] and out[4] == values[4] and out[8:] == values[8:]
    assert all(a != b for a, b in zip(out[:2] + out[5:8], values[:2] + values[5:8], strict=True))
    digits = [int(c) for c in re.sub(r"\D", "", out[1])]
    assert sum(d if i % 2 else (d * 2 - 9 if d > 4 else d * 2) for i, d in enumerate(digits)) % 10 == 0 and len(out[1]) == len(values[1])
    ips = re.findall(r"[\d.]*\d", out[3])
    assert ips[0] == ips[1] and ips[0] != "10.0.255.7" and all(int(x) < 256 for x in ips[0].split("."))
    assert re.fullmatch(r"born \d{4}-\d\d-\d\d not 1987-02-31", out[6]) and re.fullmatch(r"\+1 \(\d{3}\) \d{3}-\d{4}", out[5])


def test_feistel_is_a_permutation(spark):
    out = spark.range(1000).select(F.array_join(pii._permuted(F.lpad(F.col("id").cast("string"), 3, "0"), "0123456789", "k", "t"), "").alias("o"))
    assert out.distinct().count() == 1000
    days = spark.sql("select explode(sequence(date'1990-01-01', date'1999-12-31')) d").selectExpr("cast(d as string) d")
    assert days.select(pii._date(F.col("d"), "k").alias("o")).distinct().count() == days.count()


def test_segments_equal_definition():
    rng = random.Random(3)
    for _ in range(200):
        scores = [rng.choice([-2.0, -1.0, -0.5, 1.0, 1.5, 3.0]) for _ in range(rng.randint(0, 12))]

        def best(lo, hi):
            """Maximal segments by recursion: the best one, then both sides."""
            top = max(((sum(scores[a:b]), -(b - a), a, b) for a in range(lo, hi) for b in range(a + 1, hi + 1)), default=(0, 0, 0, 0))
            if top[0] <= 0:
                return []
            _, _, a, b = top
            return [*best(lo, a), (a, b - 1, top[0]), *best(b, hi)]

        got = toxicity.segments([(i, s) for i, s in enumerate(scores)], 0.0)
        assert sum(s for *_, s in got) == pytest.approx(sum(s for *_, s in best(0, len(scores))))
        assert max((s for *_, s in got), default=0) == max((s for *_, s in best(0, len(scores))), default=0)


def test_toxicity_learns_from_labels(spark):
    rng = random.Random(4)
    rows, labels = [], []
    for i in range(400):
        bad = i % 5 == 0
        own = [rng.choice(["river", "town", "bridge", "stone", "light", "paper"]) + rng.choice("abcdefgh") for _ in range(60)]
        if bad:
            for k in (10, 12, 15):
                own[k] = "vile" + rng.choice("abcdef")
        rows.append((i, " ".join(own), "en", "s", 1, "r"))
        labels.append((i, 1, int(bad)))
    rows += [(1000, None, None, None, None, None), (None, "x", None, None, None, None)]
    docs, marks = spark.createDataFrame(rows, SCHEMA), spark.createDataFrame([*labels, (None, 1, 1), (5000, 1, None)], "doc_id long, quality int, toxic int")
    out = {r["doc_id"]: r for r in toxicity.classify(docs, marks).collect()}
    held = [i for i in range(400) if out[i]["held_out"]]
    assert held and all((out[i]["predicted"] == 1) == (i % 5 == 0) for i in held)
    assert out[1000]["predicted"] == 0 and toxicity.classify(docs, marks.limit(0)).count() == len(rows)


def page(body, head=""):
    return f"<html><head><title>t</title>{head}</head><body>{body}</body></html>"


@pytest.mark.parametrize("share", [html_extract.LARGE_SHARE, 1.0])
def test_html(spark, monkeypatch, share):
    monkeypatch.setattr(html_extract, "LARGE_SHARE", share)  # hosts with many salts, and with one
    rows = [
        (1, "http://h.example/a", page("<nav>menu</nav><article><h1>A &amp; B</h1><p>one\n two<p><b>three</b> four<script>var x='</p>';</script></article><footer>f</footer>")),
        (2, None, None),
        (3, "x", ""),
        (4, "http://h.example/b", page("<div class='sidebar'>s</div><main><p>text<div class='comments'><p>reader</div></main>")),
        (5, "http://h.example/c", "<article><p>cut <b>off"),
    ] + [(10 + i, f"http://t.example/{i}", page(f"<div class='wrap'><p>always here</p><p>own text {i}</p></div>")) for i in range(6)]
    out = {r["page_id"]: r["text"] for r in html_extract.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert out[1] == "A & B\none two\nthree four" and out[2] == "" and out[3] == "" and out[4] == "text" and out[5] == "cut off"
    assert [out[10 + i] for i in range(6)] == [f"own text {i}" for i in range(6)]


def test_chat_records(spark):
    rows = [
        (1, 0, "system", '{"tools":[{"name":"add","parameters":{"a":{"type":"integer","required":true},"b":{"type":"integer","required":true}}}]}'),
        (1, 2, "assistant", '{"tool_calls":[{"id":"t1","name":"add","arguments":{"b":2,"a":1}},{"id":"t2","name":"add","arguments":{"a":"q","b":{"$ref":"t1"}}}]}'),
        (1, 3, "tool", '{"tool_call_id":"t1","content":"3"}'),
        (1, 4, "tool", '{"tool_call_id":"t9","content":"3"}'),
        (2, 0, None, None),
        (None, None, "user", '{"bad'),
        (3, 1, "assistant", '{"tool_calls":[{"id":"a","name":"f","arguments":{"x":{"$ref":"b"}}},{"id":"b","name":"f","arguments":{"x":{"$ref":"a"}}}]}'),
    ]
    out = {(r["conv_id"], r["kind"], r["call_id"]): r for r in chat_format.records(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).collect()}
    assert out[1, "call", "t1"]["status"] == "ok" and out[1, "call", "t1"]["json"] == '{"role":"assistant","tool_call":{"arguments":{"a":1,"b":2},"id":"t1","name":"add"}}'
    assert out[1, "call", "t2"]["status"] == "invalid: a: not integer" and out[1, "call", "t2"]["level"] == 1
    assert out[1, "result", "t1"]["place"] == 2 and out[1, "result", "t9"]["status"] == "no call"
    assert out[2, "plain", None]["json"] == '{"role":"user"}' and out[3, "call", "a"]["status"] == "cycle"
