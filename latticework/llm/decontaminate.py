"""Benchmark decontamination with the q-gram lemma.

A passage of m characters that occurs with at most e edits shares at least
m - q + 1 - q * e of its character q-grams with the text, on diagonals that spread
over at most e + 1 places. Texts are scanned once: rolling hashes of all q-grams meet the
benchmark's q-grams, hits are counted in diagonal bands of twice that width that
overlap by half, and only bands that reach the bound are verified by a banded
alignment. So nothing within the budget is missed, and nothing beyond it is reported.

Both sides are compared in lower case with white space runs as one blank. The
benchmark is the stated query set: it is read in blocks of bounded size, and each
block scans all documents with its index broadcast, whose size the block bounds.

Defined cases: null texts are empty; items shorter than ``Q`` characters are no
evidence and match nothing; items with equal texts are each reported; a null
``doc_id`` or ``item_id`` is reported as null; repeated rows are reported as often as
they occur; extra columns are ignored by ``matches`` and kept by ``drop_matches``;
empty tables match nothing.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import Rolling, fresh, lean, mix, slices

Q = 8
EDIT_RATE = 0.10
#: Characters of benchmark text in one block.
BLOCK_CHARS = 4_000_000
FILTER_BITS = 22

MATCHES = "doc_id long, item_id long, begin long, finish long, edits int"


def normalise(text: bytes) -> np.ndarray:
    """Code points in lower case, with single blanks."""
    return np.frombuffer(" ".join(text.decode().lower().split()).encode("utf-32-le"), np.uint32)


def budget(length: int, q: int = Q, rate: float = EDIT_RATE) -> int:
    """Edits allowed: the rate's share, at most what leaves the lemma's bound positive."""
    return max(0, min(int(rate * length), (length - q) // q))


def _grams(chars: np.ndarray, rolling: Rolling, q: int) -> np.ndarray:
    """Rolling hashes of all q-grams."""
    n = len(chars) - q + 1
    if n <= 0:
        return np.zeros(0, np.uint64)
    starts = np.arange(n)
    return mix(rolling.slices(chars.astype(np.uint64) + np.uint64(1), starts, starts + q))


class Index:
    """The q-grams of one block of items."""

    def __init__(self, items: list[tuple[int | None, bytes]], q: int = Q, rate: float = EDIT_RATE):
        self.q, rolling = q, Rolling(0x9E3779B97F4A7C15)
        kept = [(i, c) for i, c in ((i, normalise(t)) for i, t in items) if len(c) >= q]
        self.ids, self.chars = [i for i, _ in kept], [c for _, c in kept]
        self.length = np.array([len(c) for c in self.chars], np.int64)
        self.edits = np.array([budget(n, q, rate) for n in self.length], np.int64)
        self.need = self.length - q + 1 - q * self.edits
        grams = [_grams(c, rolling, q) for c in self.chars]
        h = np.concatenate(grams) if grams else np.zeros(0, np.uint64)
        item = np.repeat(np.arange(len(grams)), [len(g) for g in grams])
        place = np.concatenate([np.arange(len(g)) for g in grams]) if grams else np.zeros(0, np.int64)
        order = np.argsort(h, kind="stable")
        self.grams, first = np.unique(h[order], return_index=True)
        self.first = np.r_[first, len(h)]
        self.item, self.place = item[order].astype(np.int32), place[order].astype(np.int32)
        self.seen = np.zeros(1 << FILTER_BITS, bool)
        self.seen[h >> np.uint64(64 - FILTER_BITS)] = True

    def hits(self, chars: np.ndarray, rolling: Rolling) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """(position, item, place in the item) of every shared q-gram."""
        h = _grams(chars, rolling, self.q)
        at = np.flatnonzero(self.seen[h >> np.uint64(64 - FILTER_BITS)])
        k = np.searchsorted(self.grams, h[at])
        k[k == len(self.grams)] = 0
        good = self.grams[k] == h[at]
        at, k = at[good], k[good]
        counts = self.first[k + 1] - self.first[k]
        flat = np.repeat(self.first[k], counts) + np.arange(counts.sum()) - np.repeat(np.cumsum(counts) - counts, counts)
        return np.repeat(at, counts), self.item[flat], self.place[flat]


def align(item: np.ndarray, text: np.ndarray, most: int, shift: int, band: int) -> tuple[int, int] | None:
    """Least edits of the whole ``item`` against any stretch of ``text``, and where it ends; None beyond ``most``.

    Cell (i, i + d) is kept for diagonals d in [shift, shift + band); a stretch starts
    anywhere in the band for free.
    """
    far = len(item) + band + 1
    d = np.arange(band)
    cost = np.where((shift + d >= 0) & (shift + d <= len(text)), 0, far)
    for i, c in enumerate(item.tolist(), 1):
        j = i + shift + d  # columns of row i
        inside = (j >= 1) & (j <= len(text))
        same = np.zeros(band, bool)
        same[inside] = text[j[inside] - 1] == c
        step = np.where(inside, cost + ~same, far)
        up = np.r_[cost[1:], far] + 1  # an item character without partner
        best = np.minimum(step, np.where((j >= 0) & (j <= len(text)), up, far))
        cost = np.minimum.accumulate(best - d) + d  # text characters without partner
        cost = np.where((j >= 0) & (j <= len(text)), cost, far)
        if cost.min() > most:
            return None
    k = int(cost.argmin())
    return (int(cost[k]), len(item) + shift + k) if cost[k] <= most else None


def _begin(item: np.ndarray, text: np.ndarray, finish: int, edits: int) -> int:
    """Where a stretch begins that ends at ``finish`` and takes ``edits``: the same alignment, read backwards."""
    m = len(item)
    low = max(0, finish - m - edits)
    ahead = text[low:finish][::-1]
    # Backwards the stretch starts at place 0, so that only diagonals within the edits matter.
    far = m + 2 * edits + 2
    d = np.arange(-edits, edits + 1)
    cost = np.where(d >= 0, d, far)
    for i, c in enumerate(item[::-1].tolist(), 1):
        j = i + d
        inside = (j >= 1) & (j <= len(ahead))
        same = np.zeros(len(d), bool)
        same[inside] = ahead[j[inside] - 1] == c
        best = np.minimum(np.where(inside, cost + ~same, far), np.r_[cost[1:], far] + 1)
        best = np.where((j >= 0) & (j <= len(ahead)), best, far)
        cost = np.minimum(far, np.minimum.accumulate(best - d) + d)
        cost = np.where((j >= 0) & (j <= len(ahead)), cost, far)
    fits = np.flatnonzero(cost <= edits)
    return finish - (m + int(d[fits[np.abs(d[fits]).argmin()]]))


def find(chars: np.ndarray, doc_of: np.ndarray, starts: np.ndarray, index: Index, rolling: Rolling) -> list[tuple[int, int, int, int, int]]:
    """(document, item, begin, finish, edits) over several documents laid out one after another."""
    at, item, place = index.hits(chars, rolling)
    doc = doc_of[at]
    pair = doc.astype(np.int64) * len(index.ids) + item
    keys, inverse, counts = np.unique(pair, return_inverse=True, return_counts=True)
    use = (counts >= index.need[keys % max(1, len(index.ids))])[inverse]
    at, item, place, pair = at[use], item[use], place[use], pair[use]
    if not len(at):
        return []
    width = index.edits[item] + 1
    diagonal = at - starts[doc[use]] - place
    base = (diagonal + index.length[item]) // width  # not negative
    # band b covers strips b - 1 and b
    pair, base, place, diagonal = np.r_[pair, pair], np.r_[base, base + 1], np.r_[place, place], np.r_[diagonal, diagonal]
    order = np.lexsort((place, base, pair))
    p, b, j, diagonal = pair[order], base[order], place[order], diagonal[order]
    new_band = np.r_[True, (p[1:] != p[:-1]) | (b[1:] != b[:-1])]
    distinct = np.r_[True, j[1:] != j[:-1]] | new_band
    band_no = np.cumsum(new_band) - 1
    heads = np.flatnonzero(new_band)
    reached = np.bincount(band_no[distinct], minlength=len(heads)) >= index.need[p[heads] % len(index.ids)]
    found: dict[tuple[int, int], list[tuple[int, int, int]]] = {}
    ends = np.r_[heads[1:], len(p)]
    for h, z in zip(heads[reached].tolist(), ends[reached].tolist(), strict=True):
        d, it = divmod(int(p[h]), len(index.ids))
        w, m = int(index.edits[it]) + 1, int(index.length[it])
        text = chars[starts[d] : starts[d + 1] - 1]
        low = (int(b[h]) - 1) * w - m
        main = int(np.bincount(diagonal[h:z] - low).argmax()) + low
        if main >= 0 and np.array_equal(text[main : main + m], index.chars[it]):  # no edit at all
            found.setdefault((d, it), []).append((0, main, main + m))
            continue
        got = align(index.chars[it], text, int(index.edits[it]), low - w + 1, 4 * w)
        if got:
            edits, finish = got
            found.setdefault((d, it), []).append((edits, _begin(index.chars[it], text, finish, edits), finish))
    out = []
    for (d, it), regions in found.items():
        taken: list[tuple[int, int]] = []
        for edits, begin, finish in sorted(set(regions)):
            if all(finish <= a or begin >= z for a, z in taken):
                taken.append((begin, finish))
                out.append((d, it, begin, finish, edits))
    return out


def _found(index: Index, rolling: Rolling, raw: list) -> list[tuple[int, int, int, int, int]]:
    texts = [normalise(t or b"") for t in raw]
    stop = np.array([0x110000], np.uint32)  # beyond Unicode: no q-gram of an item holds it
    chars = np.concatenate([x for t in texts for x in (t, stop)])
    starts = np.cumsum([0] + [len(t) + 1 for t in texts])
    return find(chars, np.repeat(np.arange(len(texts)), np.diff(starts)), starts, index, rolling)


def _scan(shared: Broadcast):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rolling, index = Rolling(0x9E3779B97F4A7C15), shared.value
        for batch in batches:
            for part in slices(batch, "text", 1 << 19):
                ids = part.column("doc_id").to_pylist()
                rows = _found(index, rolling, part.column("text").to_pylist())
                cols = list(zip(*((ids[d], index.ids[i], b, f, e) for d, i, b, f, e in rows), strict=True)) or [()] * 5
                kinds = [pa.int64()] * 4 + [pa.int32()]
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds, strict=True)], names=["doc_id", "item_id", "begin", "finish", "edits"])

    return run


def _clean(shared: Broadcast, raw: str):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rolling, index = Rolling(0x9E3779B97F4A7C15), shared.value
        for batch in batches:
            for part in slices(batch, raw, 1 << 19):
                bad = {d for d, *_ in _found(index, rolling, part.column(raw).to_pylist())}
                yield part.select(part.schema.names[:-1]).filter(pa.array([i not in bad for i in range(part.num_rows)]))

    return run


def blocks(benchmark: DataFrame, most: int = BLOCK_CHARS) -> Iterator[list[tuple]]:
    """The benchmark's rows in blocks of at most ``most`` bytes of text (one longer item alone)."""
    block, size = [], 0
    for r in benchmark.select(F.col("item_id").cast("long"), F.col("text").cast("binary")).toLocalIterator():
        if r[1] is None:
            continue
        if block and size + len(r[1]) > most:
            yield block
            block, size = [], 0
        block.append((r[0], bytes(r[1])))
        size += len(r[1])
    if block:
        yield block


def matches(docs: DataFrame, benchmark: DataFrame, rate: float = EDIT_RATE) -> DataFrame:
    """Every benchmark item found in every document: where it begins and ends in the normalised text, and the edits."""
    rows = docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary"))
    out = None
    for block in blocks(benchmark):
        index = Index(block, Q, rate)
        if index.ids:
            found = rows.mapInArrow(lean(_scan(docs.sparkSession.sparkContext.broadcast(index))), MATCHES)
            out = found if out is None else out.unionAll(found)
    return out if out is not None else docs.sparkSession.createDataFrame([], MATCHES)


def drop_matches(docs: DataFrame, benchmark: DataFrame, rate: float = EDIT_RATE) -> DataFrame:
    """The documents in which no benchmark item was found, with all their columns; filtered where they are read."""
    out, (raw,) = docs, fresh(docs, "_raw")
    for block in blocks(benchmark):
        index = Index(block, Q, rate)
        if index.ids:
            shared = docs.sparkSession.sparkContext.broadcast(index)
            out = out.select("*", F.col("text").cast("binary").alias(raw)).mapInArrow(lean(_clean(shared, raw)), docs.schema)
    return out
