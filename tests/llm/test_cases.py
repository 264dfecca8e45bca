"""Edge cases of every corpus operator, and the pipeline against a brute-force version."""

import json
import random
import re
import sys
from pathlib import Path

import numpy as np
import pytest
from pyspark.sql import functions as F

from latticework.llm import chat_format, common, decontaminate, html_extract, pii, quality, shingle_sets, simhash, sos_packing, substring_dedup, token_packing, toxicity
from latticework.llm.common import Rolling

sys.path.insert(0, str(Path(__file__).resolve().parents[2]))
DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def documents(spark, texts, extra=""):
    """Rows of (doc_id, text), with clashing extra columns if asked for."""
    rows = [(i, t, "en", "s", len(t or ""), *("x" for _ in extra.split(",")[1:])) for i, t in texts]
    return spark.createDataFrame(rows, DOCS + extra)


CLASH = ", _raw string, _id string, _lang string, _key string, _nth string, _lost string, _text string, _RAW_ string, vertex string, copy string, host string, h string"


def test_clashing_columns_are_kept(spark):
    base = " ".join(f"w{i}" for i in range(60))
    docs = documents(spark, [(1, base), (2, base), (3, "another text " * 3), (3, "another text " * 3), (None, base)], CLASH)
    kept = simhash.keep_one(docs)
    assert kept.columns == docs.columns and sorted(str(r["doc_id"]) for r in kept.collect()) == ["1", "3", "None"]
    assert quality.keep_good(docs).columns == docs.columns and quality.keep_good(docs).count() >= 0
    bench = spark.createDataFrame([(1, base, "x")], "item_id long, text string, _raw string")
    clean = decontaminate.drop_matches(docs, bench)
    assert clean.columns == docs.columns and {r["doc_id"] for r in clean.collect()} == {3}
    assert pii.pseudonymise(docs, "k").columns == docs.columns
    for out in (substring_dedup.remove_repeats(docs), sos_packing.pack(docs), token_packing.pack_rows(docs), quality.assess(docs), simhash.near_duplicates(docs)):
        assert out.count() > 0


def test_empty_tables(spark):
    docs, chats = documents(spark, []), spark.createDataFrame([], "conv_id long, turn long, role string, text string")
    marks, pages = spark.createDataFrame([], "doc_id long, quality int, toxic int"), spark.createDataFrame([], "page_id long, url string, html string")
    for out in (pii.report(docs, "k"), toxicity.classify(docs, marks), html_extract.extract(pages), chat_format.records(chats), simhash.keep_one(docs), quality.assess(docs)):
        assert out.count() == 0


def test_long_texts_and_ties(spark):
    """A long text in op3, op6, op7, op9 and op10, twice."""
    text = " ".join(f"word{i % 997}" for i in range(40_000))
    passage = "a passage of the benchmark that is long enough to be found in the text"
    long_ = f"{text} {passage} {text} mail bob@x.example.org"
    docs = documents(spark, [(1, long_), (2, long_)])
    bench = spark.createDataFrame([(7, passage)], "item_id long, text string")
    found = decontaminate.matches(docs, bench).collect()
    assert [(r["item_id"], r["finish"] - r["begin"], r["edits"]) for r in found] == [(7, len(passage), 0)] * 2
    out = [r["text"] for r in pii.pseudonymise(docs, "k").collect()]
    assert out[0] == out[1] and len(out[0]) == len(long_) and "bob@" not in out[0] and out[0].startswith(text)
    marks = spark.createDataFrame([(1, 1, 0), (2, 1, 0)], "doc_id long, quality int, toxic int")
    assert [r["score"] for r in toxicity.classify(docs, marks).collect()] == [0.0, 0.0]
    page = spark.createDataFrame([(1, "http://h.example/", f"<article><p>{text}</p></article>")] * 2, "page_id long, url string, html string")
    assert [r["n_chars"] for r in html_extract.extract(page).collect()] == [len(text)] * 2
    chats = spark.createDataFrame([(1, 0, "user", long_)] * 2, "conv_id long, turn long, role string, text string")
    assert [json.loads(r["json"])["content"] for r in chat_format.records(chats).collect()] == [long_] * 2


def test_a_session_without_shared_folder_is_refused(spark, monkeypatch):
    class Cluster:
        master = "spark://cluster:7077"

        def getConf(self):
            return self

        def get(self, name, default=None):
            return default

    class Session:
        sparkContext, conf = Cluster(), Cluster()

    with pytest.raises(RuntimeError):
        common.shared_folder(Session())


# op2: best fit


def best_fit_by_hand(lengths, capacity):
    """Longest first, each into the fullest row that holds it; the free capacities after every step."""
    free = []
    for n in sorted(lengths, reverse=True):
        fits = [f for f in free if f >= n]
        if fits:
            free[free.index(min(fits))] -= n
        else:
            free.append(capacity - n)
    return sorted(free)


@pytest.mark.parametrize("seed", range(5))
def test_best_fit_equals_brute_force(seed):
    rng = np.random.default_rng(seed)
    capacity = int(rng.integers(3, 60))
    lengths = rng.integers(1, capacity + 1, 200)
    row, _ = token_packing.best_fit_decreasing(lengths, capacity)
    used = np.bincount(row, lengths).astype(int)
    assert sorted((capacity - used).tolist()) == best_fit_by_hand(lengths.tolist(), capacity)


def test_packed_rows_of_all_groups(spark, monkeypatch):
    """Many groups and small batches: every piece once, counts and positions right, equal rows spread."""
    monkeypatch.setattr(token_packing, "EMIT_ROWS", 3)
    rng = random.Random(3)
    texts = [(i, " ".join(rng.choice("alpha beta gamma delta".split()) for _ in range(rng.randint(0, 300)))) for i in range(60)] + [(99, "same row")] * 40
    docs = documents(spark, texts)
    rows = token_packing.pack_rows(docs, capacity=128, group_bytes=4000).collect()
    pieces = token_packing.token_pieces(docs, capacity=128).collect()
    assert sorted((d, p) for r in rows for d, p in zip(r["doc_ids"], r["pieces"], strict=True)) == sorted((r["doc_id"], r["piece"]) for r in pieces)
    assert len({r["sequence_id"] for r in rows}) == len(rows) and len({r["sequence_id"] >> 32 for r in rows if 99 in r["doc_ids"]}) > 1
    for r in rows:
        cu, positions = r["cu_seqlens"], np.frombuffer(r["position_ids"], "<u2")
        assert len(positions) == 128 and cu[0] == 0 and cu[-1] == r["n_tokens"] and len(cu) == len(r["doc_ids"]) + 1
        want = np.concatenate([np.arange(b - a) for a, b in zip([*cu], [*cu[1:], 128], strict=True)])
        assert (positions == want).all()


# op8: the rule itself


def sum_of_squares_by_hand(lengths, capacity, fresh):
    """The least sum of squared counts of open rows by free capacity that each step can reach."""
    rows, out = [], []

    def total(levels):
        return sum(levels.count(f) ** 2 for f in set(levels) if 0 < f < capacity)

    for n in lengths:
        free = [capacity - r for r in rows]
        choices = []
        for f in {f for f in free if f >= n and f > 0}:
            rest = list(free)
            rest[rest.index(f)] = f - n
            choices.append((total(rest), 0, f != n, f))
        if fresh or not choices:
            choices.append((total([*free, capacity - n]), 1, 0, capacity))
        best = min(choices)
        out.append(best[0])
        if best[1]:
            rows.append(n)
        else:
            rows[free.index(best[3])] += n
    return out


@pytest.mark.parametrize("fresh", [False, True])
@pytest.mark.parametrize("seed", range(4))
def test_sum_of_squares_rule(seed, fresh):
    rng = np.random.default_rng(seed)
    capacity = int(rng.integers(4, 30))
    lengths = rng.integers(1, capacity + 1, 100)
    row, _ = sos_packing.sum_of_squares(lengths, capacity, fresh)
    used, got = {}, []
    for n, r in zip(lengths.tolist(), row.tolist(), strict=True):
        used[r] = used.get(r, 0) + n
        free = [capacity - u for u in used.values()]
        got.append(sum(free.count(f) ** 2 for f in set(free) if 0 < f < capacity))
    assert got == sum_of_squares_by_hand(lengths.tolist(), capacity, fresh)


def test_the_plain_rule_needs_hardly_more_rows(spark):
    rng = random.Random(1)
    docs = documents(spark, [(i, "alpha " * rng.randint(1, 900)) for i in range(300)])
    count = lambda plain: sos_packing.pack(docs, plain=plain).select("sequence_id").distinct().count()
    total = sos_packing.pack(docs).agg(F.sum("length")).first()[0]
    assert -(-total // 2048) <= count(False) <= count(True) <= 1.1 * -(-total // 2048) + 1


# op3: where a passage begins


def test_begin_of_an_edited_passage():
    rng = random.Random(8)
    for _ in range(40):
        item = "".join(rng.choice("abcdef ") for _ in range(rng.randint(40, 90)))
        item = " ".join(item.split())
        own = list(item)
        for _ in range(rng.randint(0, max(1, len(own) // 16))):
            own[rng.randrange(len(own))] = rng.choice(["", "z", "yy"])
        text = " ".join(("q" * 30 + "".join(own) + "r" * 30).split())
        index = decontaminate.Index([(1, item.encode())])
        for _, _, begin, finish, edits in decontaminate._found(index, Rolling(0x9E3779B97F4A7C15), [text.encode()]):
            part = text[begin:finish]
            prev = list(range(len(part) + 1))
            for i, c in enumerate(item, 1):
                cur = [i]
                for j, x in enumerate(part, 1):
                    cur.append(min(prev[j - 1] + (c != x), prev[j] + 1, cur[j - 1] + 1))
                prev = cur
            assert prev[-1] == edits


# op4: fingerprints and links by definition


def test_simhash_digest_by_definition(spark):
    from xxhash import xxh64_intdigest

    rng = random.Random(2)
    texts = [" ".join(rng.choice("The the of Alpha beta x1 ÉTÉ".split()) for _ in range(rng.choice([0, 1, 2, 3, 4, 30]))) for _ in range(50)]
    texts += [None, "a b c", "A b\tC", "a b c"]
    docs = documents(spark, list(enumerate(texts)))

    def by_hand(text):
        words = re.findall(rb"[^\x20\x09-\x0D]+", (text or "").encode().translate(bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))))
        if not words:
            return 0
        h = [xxh64_intdigest(b" ".join(words[i : i + 3]), 42) for i in range(max(1, len(words) - 2))]
        return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))

    prints = [by_hand(t) for t in texts]
    label = list(range(len(texts)))
    for _ in texts:
        for i in range(len(texts)):
            for j in range(i):
                if (prints[i] ^ prints[j]).bit_count() <= 2:
                    label[i] = label[j] = min(label[i], label[j])
    got = {r["doc_id"]: (r["fingerprint"], r["component_id"]) for r in simhash.digest(simhash.near_duplicates(docs)).collect()}
    assert got == {i: (f"{prints[i]:016x}", label[i]) for i in range(len(texts))}


def test_prefix_bound_loses_no_similar_pair():
    rng = np.random.default_rng(4)
    for _ in range(3000):
        a = np.unique(rng.integers(0, 300, rng.integers(1, 60)))
        b = np.unique(np.r_[a[rng.random(len(a)) > rng.choice([0, 0.1, 0.3])], rng.integers(0, 300, rng.integers(0, 6))])
        if not len(b):
            continue
        last = np.unique(rng.integers(0, 300, rng.integers(0, 80)))
        keys, lengths = shingle_sets.prefixes(np.r_[a, b], np.array([len(a), len(b)]), last)
        x, y = keys[: lengths[0]], keys[lengths[0] :]
        if shingle_sets.similar(a, b):
            assert len(np.intersect1d(x, y)) and shingle_sets.may_be_similar(x, y, len(a), len(b), last)


# op5: the verdict by definition


def test_quality_verdict_by_definition(spark):
    rng = random.Random(6)
    common = [w for words in quality.COMMON_WORDS.values() for w in words.split()]
    texts = [" ".join(rng.choice(common) if rng.random() < share else "".join(rng.choice(alphabet) for _ in range(rng.randint(2, 9))) for _ in range(n)) for share in (0.0, 0.3, 0.6) for alphabet in ("abcdefghijkl", "ABC1234!?", "éàüß") for n in (10, 60, 130, 300)]
    docs = documents(spark, [(i, f"{t}\nend {i}") for i, t in enumerate(texts)])
    rows = {r["doc_id"]: r for r in docs.collect()}

    def histograms(text):
        chars = np.zeros(quality.CHAR_CLASSES)
        for c in text:
            first = c.encode()[0]
            chars[quality._CLASS[first]] += 1
        words = np.zeros(len(quality.VOCABULARY) + 1)
        for w in re.findall(r"[^\x20\x09-\x0D]+", text):
            at = [i for i, v in enumerate(quality.VOCABULARY) if w in (v, v.capitalize())]
            words[at[0] if at else -1] += 1
        return chars, words

    own = {i: histograms(r["text"]) for i, r in rows.items()}
    reference = [sum(h[k] for h in own.values()) for k in (0, 1)]

    def distance(p, q):
        p, q = p / p.sum(), q / q.sum()
        m = (p + q) / 2
        part = lambda x: float(sum(a * np.log2(a / b) for a, b in zip(x, m, strict=True) if a > 0))
        return max(0.0, (part(p) + part(q)) / 2) ** 0.5

    for r in quality.assess(docs).collect():
        far = [distance(h, q) for h, q in zip(own[r["doc_id"]], reference, strict=True)]
        assert np.allclose([r["char_distance"], r["word_distance"]], far, atol=1e-9)
        n = r["n_words"]
        strange = n >= 50 and (far[0] > quality.MAX_CHAR_DISTANCE or far[1] > quality.MAX_WORD_DISTANCE)
        strange |= n >= 100 and far[0] > quality.JOINT_CHAR_DISTANCE and far[1] > quality.JOINT_WORD_DISTANCE
        assert r["kept"] == (not r["base_failed"] and not strange)


# op6: two values never share a pseudonym


def test_pseudonyms_are_one_to_one(spark):
    values = ["Bob@x.org", "bob@x.org", "BOB@x.org", "a@x.org", "b@x.org", "1@x.org", "2@x.org", "9233A8EC" * 5, "9233a8ec" * 5, "10.0.0.1", "10.0.1.0", "+49 30 555 1234", "2001-02-03", "2001-03-02"]
    docs = documents(spark, list(enumerate(values)))
    out = [r["text"] for r in pii.pseudonymise(docs, "k").orderBy("doc_id").collect()]
    assert len(set(out)) == len(values) and all(a != b for a, b in zip(out, values, strict=True))
    assert out[0].lower() == out[1] == out[2].lower() and out[7].lower() == out[8]
    assert out != [r["text"] for r in pii.pseudonymise(docs, "other").orderBy("doc_id").collect()]
    single = spark.range(26).select(F.chr(F.col("id") + 97).alias("c")).select(F.concat("c", F.lit("@x.org")).alias("t")).select(pii._email(F.col("t"), "k").alias("o"))
    assert single.distinct().count() == 26
    assert pii.session_key(spark) == pii.session_key(spark)
    spark.conf.set("spark.latticework.pseudonym.key", "own")
    assert pii.session_key(spark) == "own"
    spark.conf.unset("spark.latticework.pseudonym.key")


# op7: what teaches


def test_training_rows_are_present_and_single(spark):
    docs = documents(spark, [(i, f"text {i}") for i in range(40)] + [(1, "text other"), (1, None)])
    marks = spark.createDataFrame([(i, 1, 0) for i in range(500)], "doc_id long, quality int, toxic int")
    rows = toxicity.training_rows(docs, marks, 20).collect()
    assert len(rows) == 20 == len({r["doc_id"] for r in rows}) and all(r["doc_id"] < 40 for r in rows)


# op9: classes, slots, repeated rows


def site(i, body=None):
    body = body or f"<h2>Story {i}</h2><div class='txt'><p>{'own words ' * 20}{i}</p><p>more {'text ' * 30}{i}</p></div>"
    return f"<html><body><div class='m1'><p>Site name</p></div><div class='x1'><p>offer {i} today</p></div><div class='wrap'>{body}</div><div class='m2'><p>all rights kept</p></div></body></html>"


PAGES = "page_id long, url string, html string"


def extracted(spark, rows):
    return {r["page_id"]: r["text"] for r in html_extract.extract(spark.createDataFrame(rows, PAGES)).collect()}


def test_slots_come_from_the_template(spark, monkeypatch):
    """Pages without any telling element: the main slots are those that hold nearly all text of the host."""
    rows = [(i, f"http://a.example/{i}", site(i)) for i in range(8)]
    want = {i: f"Story {i}\n{('own words ' * 20)}{i}\nmore {('text ' * 30)}{i}" for i in range(8)}
    assert extracted(spark, rows) == want
    twice = extracted(spark, rows + rows + [(100 + i, f"http://a.example/copy{i}", rows[0][2]) for i in range(50)])
    assert {k: v for k, v in twice.items() if k < 100} == want and {v for k, v in twice.items() if k >= 100} == {want[0]}
    empty = spark.createDataFrame([], "host string, main long, root array<long>, texts array<long>")
    monkeypatch.setattr(html_extract, "template", lambda pages: empty)
    assert "Site name" in extracted(spark, rows)[0] and "offer 0" in extracted(spark, rows)[0]


@pytest.mark.parametrize("numbers", [html_extract.BROADCAST_NUMBERS, 0])
def test_both_ways_of_meeting_the_template_agree(spark, monkeypatch, numbers):
    monkeypatch.setattr(html_extract, "BROADCAST_NUMBERS", numbers)
    rows = [(i, f"http://{h}.example/{i}", site(i)) for i, h in enumerate("aaaaaabbbbcc")]
    out = extracted(spark, rows)
    assert all(("Site name" in out[i]) == (h == "c") for i, h in enumerate("aaaaaabbbbcc"))


def test_classes_equal_brute_force(spark):
    """Equal occurrence vectors over distinct pages, by page, token and count."""
    rng = random.Random(3)
    htmls = []
    for i in range(12):
        items = "".join(f"<li>x{rng.randint(0, 3)}</li>" for _ in range(rng.randint(1, 3)))
        htmls.append(f"<html><body><ul>{items}</ul><div class=a><p>t{i}</p></div>{'<i></i><section><p>s</p></section>' if i else ''}<p>always</p></body></html>")
    rows = [(i, f"http://b.example/{i}", h) for i, h in enumerate(htmls)]
    rows += rows[:5] + [(50 + i, f"http://b.example/again{i}", htmls[3]) for i in range(9)]
    got = {r["token"]: (r["v1"], r["v2"], r["support"]) for r in html_extract.vectors(spark.createDataFrame(rows, PAGES)).collect()}
    vectors = {}
    for p, h in enumerate(htmls):
        for token, (_, _, n, _, _) in html_extract.page_tokens(h).items():
            vectors.setdefault(token, [0] * len(htmls))[p] = n
    frequent = {t: tuple(v) for t, v in vectors.items() if sum(x > 0 for x in v) >= 11}
    assert set(got) == set(frequent)
    assert all(abs(got[t][2] - sum(x > 0 for x in v)) < 1e-6 for t, v in frequent.items())
    for a in frequent:
        for b in frequent:
            assert (got[a][:2] == got[b][:2]) == (frequent[a] == frequent[b])


def test_pages_against_the_template_are_read_whole(spark):
    rows = [(i, f"http://a.example/{i}", site(i)) for i in range(20)] + [(50, "http://a.example/odd", "<html><body><div class='m2'><p>first</p></div><div class='wrap'><p>last")]
    assert extracted(spark, rows)[50] == "first\nlast"
    assert extracted(spark, [(1, "u", "a <span class='ad'>x</span> b<br>c")])[1] == "a b\nc"


# op10: random calls against Python


def test_chat_cases(spark):
    rows = [
        (4, 1, "assistant", '{"content":"hello","tool_calls":[]}'),
        (4, 2, "assistant", '{"content":"and","extra":[1],"tool_calls":[{"id":"z","type":"function","function":{"name":"g","arguments":"{\\"s\\":\\"12\\",\\"t\\":\\"{abc}\\",\\"n\\":{\\"b\\":1,\\"a\\":2}}"}}]}'),
        (4, 3, "assistant", '{"tool_calls":[{"id":"y","name":"g","arguments":{"x":[{"$ref":"nope"}]}},5]}'),
        (None, 3, "assistant", '{"tool_calls":[{"id":"y","name":"g"}]}'),
        (None, 4, "assistant", '{"tool_calls":[{"id":"y","name":"g"}]}'),
        (5, 0, "system", '{"tools":[{"type":"function","function":{"name":"add","parameters":{"type":"object","properties":{"a":{"type":"integer"},"b":{"type":["string","null"]}},"required":["a"]}}}]}'),
        (5, 1, "assistant", '{"tool_calls":[{"id":"t1","name":"add","arguments":{"a":"12","b":null}},{"id":"t2","name":"add","arguments":{"b":3}},{"id":"t3","name":"add","arguments":{"a":{"$ref":"t1"}}}]}'),
        (5, 2, "tool", '{"tool_call_id":"t3","content":{"z":1,"a":[2]},"is_error":false}'),
        (5, 3, "assistant", '{"tool_calls":[{"id":"t3","name":"add","arguments":{"a":1}}]}'),
        (6, 0, "user", '{"a":1,"a":2,"tool_calls":[1]}'),
    ]
    chats = spark.createDataFrame([(*r, "x") for r in rows], "conv_id long, turn long, role string, text string, kind string")
    out = {(r["conv_id"], r["turn"], r["kind"], r["call_id"]): r for r in chat_format.records(chats).collect()}
    assert out[4, 1, "plain", None]["json"] == '{"content":"hello","role":"assistant"}'
    assert out[4, 2, "plain", None]["json"] == '{"content":"and","extra":[1],"role":"assistant"}'
    assert out[4, 2, "call", "z"]["json"] == '{"role":"assistant","tool_call":{"arguments":{"n":{"a":2,"b":1},"s":"12","t":"{abc}"},"id":"z","name":"g","type":"function"}}'
    assert out[4, 3, "call", "y"]["status"] == "unknown reference" and out[4, 3, "call", None]["json"] == '{"role":"assistant","tool_call":{"value":5}}'
    assert {out[None, t, "call", "y"]["status"] for t in (3, 4)} == {"no result"}
    assert out[5, 1, "call", "t1"]["status"] == "invalid: a: not integer" and out[5, 1, "call", "t2"]["status"] == "invalid: a: missing; b: not string or null"
    assert out[5, 1, "call", "t3"]["status"] == "ok" and out[5, 1, "call", "t3"]["level"] == 1 and out[5, 3, "call", "t3"]["status"] == "repeated id"
    assert out[5, 2, "result", "t3"]["json"] == '{"content":{"a":[2],"z":1},"is_error":false,"role":"tool","tool_call_id":"t3"}'
    assert out[6, 0, "plain", None]["json"] == json.dumps({"content": rows[-1][3], "role": "user"}, separators=(",", ":"))


def test_random_calls_equal_python(spark):
    rng = random.Random(11)

    def value(depth=0):
        kind = rng.randrange(7 if depth < 3 else 5)
        if kind == 0:
            return rng.randint(-(10**12), 10**12)
        if kind == 1:
            return rng.choice([True, False, None])
        if kind == 2:
            return rng.choice(["", "12", "{abc}", 'quo"te', "back\\slash", "é\n\t", "a/b"])
        if kind == 3:
            return rng.randint(1, 99) + 0.5
        if kind == 4:
            return {"$ref": f"c{rng.randint(0, 9)}"}
        if kind == 5:
            return [value(depth + 1) for _ in range(rng.randint(0, 3))]
        return {rng.choice("zyxabc"): value(depth + 1) for _ in range(rng.randint(0, 3))}

    canonical = lambda x: json.dumps(x, sort_keys=True, separators=(",", ":"), ensure_ascii=False)

    def mentioned(x):
        if isinstance(x, dict):
            own = [x["$ref"]] if set(x) == {"$ref"} else []
            return own + [r for v in x.values() for r in mentioned(v)]
        return [r for v in x for r in mentioned(v)] if isinstance(x, list) else []

    rows, calls = [], {}
    for conv in range(12):
        ids = [f"c{k}" for k in range(10)]
        rng.shuffle(ids)
        for turn, id_ in enumerate(ids[: rng.randint(1, 10)]):
            arguments = {k: value() for k in rng.sample("pqrs", rng.randint(0, 4))}
            calls[conv, id_] = arguments
            rows.append((conv, turn, "assistant", json.dumps({"tool_calls": [{"name": "f", "arguments": arguments, "id": id_}]})))
    answered = {k for k in calls if rng.random() < 0.7}
    rows += [(c, 50, "tool", json.dumps({"tool_call_id": i, "content": "r"})) for c, i in answered]
    out = {(r["conv_id"], r["call_id"]): r for r in chat_format.records(spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")).where("kind = 'call'").collect()}

    def level(key, above=()):
        """Longest chain, or -1 on or behind a cycle."""
        if key in above:
            return -1
        below = [level((key[0], r), (*above, key)) for r in mentioned(calls[key]) if (key[0], r) in calls]
        return -1 if -1 in below else 1 + max(below, default=-1)

    assert set(out) == set(calls)
    for key, arguments in calls.items():
        got = out[key]
        assert got["json"] == canonical({"role": "assistant", "tool_call": {"arguments": arguments, "id": key[1], "name": "f"}})
        assert got["level"] == level(key)
        lost = any((key[0], r) not in calls for r in mentioned(arguments))
        assert got["status"] == ("cycle" if level(key) < 0 else "unknown reference" if lost else "ok" if key in answered else "no result")


# The pipeline


def test_pipeline_equals_brute_force(spark, tmp_path):
    pipeline = pytest.importorskip("corpus_pipeline")
    from tokenizers import Tokenizer

    from latticework.llm.tokens import default_path

    rng = random.Random(9)
    common = quality.COMMON_WORDS["en"].split()
    prose = lambda n: " ".join(rng.choice(common) if rng.random() < 0.5 else rng.choice("river bridge stone paper light winter garden") + rng.choice(["", "s", "ly"]) for _ in range(n))
    item = "which of the towns on the long river has the oldest bridge made of stone"
    texts = {i: prose(rng.randint(40, 200)) for i in range(30)}
    texts |= {30: texts[0], 31: texts[1] + " and more", 32: "short text", 33: "", 34: None, 35: "a b c d e f g h " * 20}
    texts |= {36: f"{prose(60)} {item} {prose(60)}", 37: f"{prose(80)} mail jane.doe@x.example.org and 2001-02-03"}
    documents(spark, list(texts.items())).coalesce(1).write.parquet(str(tmp_path / "documents.parquet"))
    spark.createDataFrame([(1, item)], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    spark.conf.set("spark.latticework.pseudonym.key", "k")
    try:
        out = pipeline.run(spark, str(tmp_path)).collect()
    finally:
        spark.conf.unset("spark.latticework.pseudonym.key")
    # Quality by the base rules (the verdict has its own test), then the smallest id of similar texts.
    left = {}
    verdict = {r["doc_id"]: r["kept"] for r in quality.assess(spark.read.parquet(str(tmp_path / "documents.parquet"))).collect()}
    assert not any(verdict[i] for i in (32, 33, 34, 35)) and sum(verdict.values()) > 25
    sets = {i: {tuple(w[k : k + 5]) for k in range(len(w) - 4)} for i, t in texts.items() if verdict[i] for w in [t.split()]}
    for i in sorted(sets):
        if not any(len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) for j in left):
            left[i] = texts[i]
    left = {i: t for i, t in left.items() if item not in t}
    assert 30 not in left and 31 not in left and 36 not in left
    whole, pieces = Tokenizer.from_file(default_path()), {}
    for i, t in left.items():
        if i == 37:
            t = [r["text"] for r in pii.pseudonymise(documents(spark, [(37, t)]), "k").collect()][0]
            assert "jane" not in t and "2001-02-03" not in t
        pieces[i] = len(whole.encode(t, add_special_tokens=False).ids) + 1
    got = {}
    for r in out:
        got[r["doc_id"]] = got.get(r["doc_id"], 0) + r["length"]
    assert got == pieces
    rows = {}
    for r in out:
        rows.setdefault(r["sequence_id"], []).append((r["offset"], r["length"]))
    for own in rows.values():
        assert [o for o, _ in sorted(own)] == np.r_[0, np.cumsum([n for _, n in sorted(own)])[:-1]].tolist() and sum(n for _, n in own) <= 2048
