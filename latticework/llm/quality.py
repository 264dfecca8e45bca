"""Quality rules: base counts, then the divergence from the corpus' own language references.

A document's histograms over character classes and over common words are compared,
by Jensen-Shannon distance, with those of each reference language; the references
are summed over all documents of the table that carry that language. A document
fails if it is very far from every language in one histogram, or far in both. Texts under a minimum
length are judged by the base rules alone, as their histograms say little.

Defined cases: a null or empty text has no words and fails the base rules; null or
unknown ``lang`` adds to no reference and is compared like any other; where a
language has no document its reference is left out, and with no reference at all the
base rules decide; repeated rows count as often as they occur; extra columns are
ignored by ``assess`` and kept by ``keep_good``; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import fresh, lean, slices, staged, window_hashes, word_hashes

#: Frequent function words of each reference language (fixed values).
COMMON_WORDS = {
    "de": "der die und in den von zu das mit sich des auf für ist im dem nicht ein eine als",
    "en": "the of and to in a is that it for on was with as be by at this are from",
    "es": "de la que el en y a los del se las por un para con no una su al es",
    "fr": "de la le et les des en un une du que est pour qui dans par sur au avec pas",
}
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30
REPEAT_WINDOW = 8
#: Words below which no histogram is judged.
GUARD_WORDS = 50
#: A document is strange beyond either distance alone, or, with twice the guard, beyond both joint ones.
MAX_CHAR_DISTANCE, MAX_WORD_DISTANCE = 0.25, 0.45
JOINT_CHAR_DISTANCE, JOINT_WORD_DISTANCE = 0.12, 0.265

SYMBOLS = b"#*$%&|<>"
#: Character classes by first byte: lower case, upper case, beyond ASCII, digit, white space, punctuation, symbol; 7 continues a character.
_CLASS = np.full(256, 5)
_CLASS[97:123], _CLASS[65:91], _CLASS[48:58], _CLASS[192:], _CLASS[128:192] = 0, 1, 3, 2, 7
_CLASS[[9, 10, 11, 12, 13, 32]] = 4
_CLASS[list(SYMBOLS + b"@^_~`{}[]\\/=+")] = 6
CHAR_CLASSES = 7
VOCABULARY = sorted({w for words in COMMON_WORDS.values() for w in words.split()})

_FEATURES = "doc_id long, lang string, row_key long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, chars array<int>, common array<int>"


def _dup_lines(text: bytes) -> int:
    lines = [x for x in text.split(b"\n") if x.split()]
    return len(lines) - len(set(lines))


def repeat_words(words: np.ndarray, counts: np.ndarray, width: int = REPEAT_WINDOW) -> np.ndarray:
    """Per text: words in windows of ``width`` that the text holds twice or more."""
    h, starts = window_hashes(words, counts, width)
    out = np.zeros(len(counts), np.int64)
    if not len(h):
        return out
    doc = np.repeat(np.arange(len(counts)), counts)
    order = np.lexsort((h, doc[starts]))
    hs, ds = h[order], doc[starts][order]
    same = (hs[1:] == hs[:-1]) & (ds[1:] == ds[:-1])
    twice = starts[order[np.r_[False, same] | np.r_[same, False]]]
    cover = np.zeros(len(words) + 1, np.int64)
    np.add.at(cover, twice, 1)
    np.add.at(cover, twice + width, -1)
    np.add.at(out, doc[np.cumsum(cover[:-1]) > 0], 1)
    return out


def _measured(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[tuple[pa.RecordBatch, pa.RecordBatch]]:
    """Slices of the batches with their features; ``names``: the columns of doc_id, lang, row key and text."""
    forms = [w.encode() for w in VOCABULARY] + [w.capitalize().encode() for w in VOCABULARY]
    known, _ = word_hashes([b" ".join(forms)])
    by = np.argsort(known)
    known, bin_of = known[by], np.tile(np.arange(len(VOCABULARY)), 2)[by]
    bins = len(VOCABULARY) + 1

    def block(ids: list, langs: list, keys: list, texts: list[bytes]) -> pa.RecordBatch:
        words, counts = word_hashes(texts)
        at = np.minimum(np.searchsorted(known, words), len(known) - 1)
        which = np.where(known[at] == words, bin_of[at], bins - 1)
        doc = np.repeat(np.arange(len(texts)), counts)
        common = np.bincount(doc * bins + which, minlength=len(texts) * bins).reshape(-1, bins)
        classes = np.stack([np.bincount(_CLASS[np.frombuffer(t, np.uint8)], minlength=8)[:CHAR_CLASSES] for t in texts])
        columns = [
            pa.array(ids, pa.int64()), pa.array(langs, pa.string()), pa.array(keys, pa.int64()), pa.array(counts, pa.int64()),
            pa.array(classes.sum(1) - classes[:, 4], pa.int64()),
            pa.array([len(t) - len(t.translate(None, SYMBOLS)) for t in texts], pa.int64()),
            pa.array([_dup_lines(t) for t in texts], pa.int64()),
            pa.array(repeat_words(words, counts), pa.int64()),
            pa.array(classes.tolist(), pa.list_(pa.int32())), pa.array(common.tolist(), pa.list_(pa.int32())),
        ]
        return pa.RecordBatch.from_arrays(columns, names=["doc_id", "lang", "row_key", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "chars", "common"])

    for batch in batches:
        for part in slices(batch, names[-1], 1 << 20):
            ids, langs, keys, texts = (part.column(n).to_pylist() for n in names)
            yield part, block(ids, langs, keys, [t or b"" for t in texts])


INPUTS = ["_id", "_lang", "_key", "_raw"]


def _features(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    return (found for _, found in _measured(batches, INPUTS))


def features(docs: DataFrame) -> DataFrame:
    """Base counts and both histograms of every row."""
    return docs.select(*_inputs(INPUTS)).mapInArrow(lean(_features), _FEATURES)


def _inputs(names: list[str]) -> list:
    own = [F.col("doc_id").cast("long"), F.col("lang").cast("string"), F.xxhash64("doc_id", "text"), F.col("text").cast("binary")]
    return [c.alias(n) for c, n in zip(own, names, strict=True)]


def references(rows: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """The summed histograms of each reference language (at most one row a language)."""
    sums = [F.sum(F.col("chars")[i]).alias(f"c{i}") for i in range(CHAR_CLASSES)] + [F.sum(F.col("common")[i]).alias(f"w{i}") for i in range(len(VOCABULARY) + 1)]
    found = rows.where(F.col("lang").isin(list(COMMON_WORDS))).groupBy("lang").agg(*sums).orderBy("lang").collect()
    table = np.array([[float(x) for x in r[1:]] for r in found]).reshape(len(found), CHAR_CLASSES + len(VOCABULARY) + 1)
    table = table[table[:, CHAR_CLASSES:].sum(1) > 0]
    return table[:, :CHAR_CLASSES], table[:, CHAR_CLASSES:]


def js_distance(p: np.ndarray, q: np.ndarray) -> np.ndarray:
    """Jensen-Shannon distances (base 2) of each row of ``p`` to each row of ``q``."""
    p = p / np.maximum(p.sum(1, keepdims=True), 1e-300)
    q = q / np.maximum(q.sum(1, keepdims=True), 1e-300)
    out = np.zeros((len(p), len(q)))
    for j in range(len(q)):
        m = (p + q[j]) / 2
        with np.errstate(divide="ignore", invalid="ignore"):
            left = np.where(p > 0, p * np.log2(p / m), 0).sum(1)
            right = np.where(q[j] > 0, q[j] * np.log2(q[j] / m), 0).sum(1)
        out[:, j] = np.sqrt(np.maximum(0, (left + right) / 2))
    return out


def verdicts(found: pa.RecordBatch, chars: np.ndarray, common: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(base failed, kept, both distances) of measured rows."""
    n, repeat = (found.column(k).to_numpy(zero_copy_only=False) for k in ("n_words", "n_repeat_words"))
    failed = (n < MIN_WORDS) | (100 * repeat > MAX_REPEAT_PERCENT * n)
    far = np.zeros((2, len(n)))
    if len(chars) and len(n):
        for k, (name, reference) in enumerate((("chars", chars), ("common", common))):
            own = found.column(name).flatten().to_numpy().reshape(len(n), -1).astype(float)
            far[k] = js_distance(own, reference).min(1)
    strange = (n >= GUARD_WORDS) & ((far[0] > MAX_CHAR_DISTANCE) | (far[1] > MAX_WORD_DISTANCE))
    strange |= (n >= 2 * GUARD_WORDS) & (far[0] > JOINT_CHAR_DISTANCE) & (far[1] > JOINT_WORD_DISTANCE)
    return failed, ~failed & ~strange, far


def _judge(chars: np.ndarray, common: np.ndarray):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for found in batches:
            failed, kept, far = verdicts(found, chars, common)
            base = ["doc_id", "row_key", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]
            yield pa.RecordBatch.from_arrays([*(found.column(k) for k in base), pa.array(failed), pa.array(kept), pa.array(far[0]), pa.array(far[1])], names=[*base, "base_failed", "kept", "char_distance", "word_distance"])

    return run


def _filter(chars: np.ndarray, common: np.ndarray, names: list[str]):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part, found in _measured(batches, names):
            yield part.select(part.schema.names[:-4]).filter(pa.array(verdicts(found, chars, common)[1]))

    return run


def assess(docs: DataFrame) -> DataFrame:
    """Base counts, verdicts and distances of every row; ``row_key`` is ``xxhash64(doc_id, text)``."""
    rows = staged(features(docs))
    schema = "doc_id long, row_key long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, char_distance double, word_distance double"
    return rows.mapInArrow(_judge(*references(rows)), schema)


def keep_good(docs: DataFrame) -> DataFrame:
    """The documents that pass, with all their columns.

    Two scans and no exchange of texts: the references are summed first, then every
    row is measured and judged where it is read.
    """
    names = fresh(docs, *INPUTS)
    return docs.select("*", *_inputs(names)).mapInArrow(lean(_filter(*references(features(docs)), names)), docs.schema)


def digest(result: DataFrame) -> DataFrame:
    return result.drop("row_key")
