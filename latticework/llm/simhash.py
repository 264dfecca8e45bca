"""SimHash near-duplicates through a covering code of anchors.

The anchors are pairs of codewords of the perfect [23,12] code on the first two
23-bit blocks of a fingerprint (the last 18 bits belong to the all-zero word): each
block lies within 3 bits of one codeword. Two fingerprints within the threshold have
a midpoint within half of it of both, and the midpoint lies within the covering
radius of its anchor. So a fingerprint is replicated to the nearest anchors of all
points within half the threshold of it, about ten of 16.8 million, and every linked
pair meets at an anchor. There fingerprints are compared exactly.

Only distinct fingerprints are replicated, so exact copies cost nothing here. At an
anchor with many fingerprints no pairs are formed: two of them differ in at most two
bits exactly if they share a point within one bit of both, so they are joined
through the 65 such points of each, in linear time. Anchors above ``HOT`` fingerprints
are split over the cluster by those points, each of which has at most 65 owners.

Defined cases: a null text counts as empty, and empty texts have fingerprint zero; a null
``doc_id`` gets a fingerprint but belongs to a component only through equal
fingerprints of other rows, else its component is null; repeated rows are returned
as often as they occur; extra columns are ignored; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import cache
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from latticework.llm.common import fresh, lean, slices, staged
from latticework.llm.components import components
from latticework.llm.shingle_sets import LOWER, SHARE, WIDTH, similar_texts

SHINGLE = 3
THRESHOLD = 2
SEED = 42
#: Fingerprints at one anchor beyond which its comparison is spread over the cluster.
HOT = 20_000
#: Classes of several rows up to which their first rows are broadcast (6 MB).
BROADCAST_CLASSES = 250_000


def fingerprint(text: bytes, width: int = SHINGLE) -> int:
    """The 64-bit fingerprint: each bit is the strict majority over the shingles' hashes."""
    from xxhash import xxh64_intdigest

    words = text.translate(LOWER).split()
    if not words:
        return 0
    if len(words) <= width:
        return xxh64_intdigest(b" ".join(words), SEED)
    shingles = map(b" ".join, zip(*(words[i:] for i in range(width)), strict=False))
    h = np.array([xxh64_intdigest(s, SEED) for s in shingles], "<u8")
    ones = np.zeros(64, np.int64)
    for i in range(0, len(h), 1 << 15):
        ones += np.unpackbits(h[i : i + (1 << 15)].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(h), bitorder="little").view("<u8")[0])


def _fingerprints(width: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 4 << 20):
                fps = np.array([fingerprint(t or b"", width) for t in part.column("text").to_pylist()], np.uint64).view(np.int64)
                yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(fps, pa.int64())], names=["doc_id", "fp"])

    return run


def fingerprints(docs: DataFrame, width: int = SHINGLE) -> DataFrame:
    """(doc_id, fp): the fingerprint as a signed 64-bit number."""
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary")).mapInArrow(lean(_fingerprints(width)), "doc_id long, fp long")


def _nearest_codeword() -> np.ndarray:
    """For each 23-bit word the 12 message bits of the nearest codeword of the perfect code."""
    generator = 0b110001110101  # fixed value: the code's generator polynomial x^11+x^10+x^6+x^5+x^4+x^2+1

    def remainder(v: np.ndarray) -> np.ndarray:
        v = v.copy()
        for bit in range(22, 10, -1):
            v ^= np.where(v >> bit & 1, generator << (bit - 11), 0)
        return v

    errors = [0] + [sum(1 << b for b in bits) for k in (1, 2, 3) for bits in combinations(range(23), k)]
    leader = np.zeros(1 << 11, np.int64)
    leader[remainder(np.array(errors))] = errors
    table = np.empty(1 << 23, np.int16)
    for start in range(0, 1 << 23, 1 << 17):
        words = np.arange(start, start + (1 << 17), dtype=np.int64)
        table[start : start + (1 << 17)] = (words ^ leader[remainder(words)]) >> 11
    return table


@cache
def _anchor_table() -> np.ndarray:
    """The table of this process; workers keep it from task to task."""
    return _nearest_codeword()


def anchors(fps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(position in ``fps``, anchor): the nearest anchor of each point within one bit of a fingerprint."""
    table = _anchor_table()
    low, high = (fps & np.uint64((1 << 23) - 1)).astype(np.int64), (fps >> np.uint64(23) & np.uint64((1 << 23) - 1)).astype(np.int64)
    flips = np.r_[0, 1 << np.arange(23)]
    lows, highs = table[low[:, None] ^ flips].astype(np.int64), table[high[:, None] ^ flips].astype(np.int64)
    all_ = np.concatenate([(highs[:, :1] << 12) | lows, (highs[:, 1:] << 12) | lows[:, :1]], axis=1)
    all_.sort(axis=1)
    keep = np.concatenate([np.ones((len(fps), 1), bool), all_[:, 1:] != all_[:, :-1]], axis=1)
    where = np.nonzero(keep)
    return where[0], all_[where]


def _replicate(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        fps, vertex = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(zero_copy_only=False)
        for s in range(0, len(fps), 4096):
            at, anchor = anchors(fps[s : s + 4096].view(np.uint64))
            yield pa.RecordBatch.from_arrays([pa.array(anchor), pa.array(fps[s + at]), pa.array(vertex[s + at])], names=["anchor", "fp", "vertex"])


def links_within(fps: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """A spanning set of the links (pairs at most two bits apart) among distinct fingerprints."""
    n = len(fps)
    if n <= 1500:
        left, right = [], []
        for s in range(0, n, 256):
            near = np.bitwise_count(fps[s : s + 256, None] ^ fps[None, :]) <= THRESHOLD
            a, b = np.nonzero(near)
            a += s
            left.append(a[a < b])
            right.append(b[a < b])
        a, b = np.concatenate(left), np.concatenate(right)
        return _forest(n, a, b)
    flips = np.r_[np.uint64(0), np.uint64(1) << np.arange(64, dtype=np.uint64)]
    parts, left, right = max(1, n // 20_000), [], []
    for part in range(parts):  # shares of the points, so that memory stays bounded
        point, owner = [], []
        for f in flips:
            z = fps ^ f
            own = np.flatnonzero((z * np.uint64(0x9E3779B97F4A7C15) >> np.uint64(40)) % np.uint64(parts) == part)
            point.append(z[own])
            owner.append(own)
        point, owner = np.concatenate(point), np.concatenate(owner)
        by = np.argsort(point, kind="stable")
        same = point[by][1:] == point[by][:-1]
        a, b = _forest(n, owner[by][:-1][same], owner[by][1:][same])
        left.append(a)
        right.append(b)
    return _forest(n, np.concatenate(left), np.concatenate(right))


def _forest(n: int, a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Star edges (member, root) of the components of the given edges over 0..n-1."""
    label = np.arange(n)
    while len(a):
        m = np.minimum(label[a], label[b])
        np.minimum.at(label, label[a], m)
        np.minimum.at(label, label[b], m)
        while (jump := label[label]).tobytes() != label.tobytes():
            label = jump
        open_ = label[a] != label[b]
        a, b = a[open_], b[open_]
    member = np.flatnonzero(label != np.arange(n))
    return member, label[member]


def _compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Rows sorted by anchor; emits links as pairs of vertices, each anchor with its own spanning set."""

    def done(anchor: np.ndarray, fp: np.ndarray, vertex: np.ndarray) -> pa.RecordBatch:
        edges = np.flatnonzero(np.r_[True, anchor[1:] != anchor[:-1], True]) if len(anchor) else np.zeros(1, np.int64)
        sizes = np.diff(edges)
        left, right = [], []
        pair = edges[:-1][sizes == 2]
        near = pair[np.bitwise_count((fp[pair] ^ fp[pair + 1]).view(np.uint64)) <= THRESHOLD]
        left.append(near)
        right.append(near + 1)
        for s, n in zip(edges[:-1][sizes > 2].tolist(), sizes[sizes > 2].tolist(), strict=True):
            a, b = links_within(fp[s : s + n].view(np.uint64))
            left.append(a + s)
            right.append(b + s)
        return pa.RecordBatch.from_arrays([pa.array(vertex[np.concatenate(left)], pa.int64()), pa.array(vertex[np.concatenate(right)], pa.int64())], names=["a", "b"])

    held: list[tuple] = []
    for batch in batches:
        cols = tuple(batch.column(i).to_numpy(zero_copy_only=False) for i in range(3))
        if not len(cols[0]):
            continue
        cut = int(np.searchsorted(cols[0], cols[0][-1]))
        if cut or (held and held[-1][0][-1] != cols[0][-1]):
            held.append(tuple(c[:cut] for c in cols))
            yield done(*(np.concatenate(c) for c in zip(*held, strict=True)))
            held = []
        held.append(tuple(c[cut:] for c in cols))
    if held:
        yield done(*(np.concatenate(c) for c in zip(*held, strict=True)))


def _points(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    flips = np.r_[np.int64(0), (np.uint64(1) << np.arange(64, dtype=np.uint64)).view(np.int64)]
    for batch in batches:
        fps, vertex = batch.column(0).to_numpy(zero_copy_only=False), batch.column(1).to_numpy(zero_copy_only=False)
        yield pa.RecordBatch.from_arrays([pa.array((fps[:, None] ^ flips).ravel()), pa.array(np.repeat(vertex, 65))], names=["point", "vertex"])


def links(distinct: DataFrame, hot: int = HOT) -> DataFrame:
    """(a, b): vertex pairs that span all links among distinct fingerprints (fp, vertex)."""
    replicas = distinct.mapInArrow(lean(_replicate), "anchor long, fp long, vertex long")
    # At most ten replicas a fingerprint on average, so at most 10 * n / hot rows: one in thousands.
    crowded = staged(replicas.groupBy("anchor").count().where(F.col("count") > hot).select("anchor"))
    spread = None
    if not crowded.isEmpty():
        own = replicas.join(crowded, "anchor", "left_semi").select("fp", "vertex").distinct()
        points = own.mapInArrow(_points, "point long, vertex long")
        least = points.groupBy("point").agg(F.min("vertex").alias("b"), F.count(F.lit(1)).alias("n")).where("n > 1")
        spread = points.join(least, "point").where("vertex <> b").select(F.col("vertex").alias("a"), "b")
        replicas = replicas.join(crowded, "anchor", "left_anti")
    near = replicas.repartition("anchor").sortWithinPartitions("anchor").mapInArrow(lean(_compare), "a long, b long")
    return near if spread is None else near.unionAll(spread)


def near_duplicates(docs: DataFrame, width: int = SHINGLE, hot: int = HOT) -> DataFrame:
    """(doc_id, fp, component_id) of every row; see the module for links and components."""
    prints = staged(fingerprints(docs, width))
    distinct = staged(prints.where("doc_id is not null").groupBy("fp").agg(F.min("doc_id").alias("vertex")))
    found = components(links(distinct, hot))
    class_of = distinct.join(found, "vertex", "left").select("fp", F.coalesce("component", "vertex").alias("component_id"))
    return prints.join(class_of, "fp", "left").select("doc_id", "fp", "component_id")


def keep_one(docs: DataFrame, width: int = WIDTH, share: tuple[int, int] = SHARE) -> DataFrame:
    """One document of each group of similar texts, that of the smallest ``doc_id``, with all its columns.

    Groups are the components of the links of ``shingle_sets``, as a distance in bits
    cannot reach a similarity. Rows with a null ``doc_id`` all stay. A row is its
    ``doc_id`` and text hash: rows of one ``doc_id`` with unlike texts all stay; of
    similar ones the smallest text hash stays, once.
    """
    lost_id, lost_text, nth_row = fresh(docs, "_lost", "_text", "_nth")
    own_id, text_hash = F.col("doc_id").cast("long"), F.xxhash64(F.coalesce("text", F.lit("")))
    known = docs.where("doc_id is not null")
    rows = known.select(own_id.alias("doc_id"), text_hash.alias("vertex"))
    placed = staged(rows.join(similar_texts(known, width, share), "vertex", "left").select("doc_id", "vertex", F.coalesce("component", "vertex").alias("class")))
    first = placed.groupBy("class").agg(F.min(F.struct("doc_id", "vertex")).alias("first"), F.count(F.lit(1)).alias("rows")).where("rows > 1").select("class", "first")
    # Staged, so that a large class is no part of the aggregate's partitioning and its rows can be split.
    first = staged(first)
    lost = placed.join(F.broadcast(first) if first.count() <= BROADCAST_CLASSES else first, "class").where("doc_id <> first.doc_id or vertex <> first.vertex").select(F.col("doc_id").alias(lost_id), F.col("vertex").alias(lost_text)).distinct()
    left = docs.join(lost, (own_id == F.col(lost_id)) & (text_hash == F.col(lost_text)), "left_anti")
    # Only equal rows that occur several times are numbered.
    many = placed.groupBy(F.col("doc_id").alias(lost_id), F.col("vertex").alias(lost_text)).count().where("count > 1").select(lost_id, lost_text)
    if many.isEmpty():
        return left
    repeats = (own_id == F.col(lost_id)) & (text_hash == F.col(lost_text))
    kept, repeated = left.join(many, repeats, "left_anti"), left.join(many, repeats, "left_semi")
    nth = Window.partitionBy(own_id, text_hash).orderBy(F.xxhash64("text"))
    return kept.unionByName(repeated.withColumn(nth_row, F.row_number().over(nth)).where(F.col(nth_row) == 1).drop(nth_row))


def digest(result: DataFrame) -> DataFrame:
    """What the query returns: the fingerprint as 16 hexadecimal digits."""
    return result.select("doc_id", F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"), "component_id")
