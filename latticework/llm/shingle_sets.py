"""Near-duplicates by the exact Jaccard similarity of word-shingle sets.

Two texts are linked if their sets of ``width``-word shingles share at least ``SHARE``
of their union. Candidates come from two sources, and each is verified exactly:

* SimHash fingerprints of the sets that meet at an anchor of the covering code
  (``simhash.links``): most copies with few edits;
* what a fingerprint of 64 bits cannot find, as at 0.8 two of them differ in up to some
  eleven bits and half that distance is millions of points: a prefix filter, which loses no
  pair. If all sets are sorted in one common order, two sets of similarity s share an
  element among the first n - ceil(s * n) + 1 of each. The common order is by hash, with
  shingles that are frequent in a sample of the texts last; the sample moves work only, as
  any common order gives the same links.

Exact copies are one vertex, the 64-bit hash of their text. Map tasks combine the
prefix elements of a chunk of texts: an element of several texts of the chunk is known to be
shared, and one entry of it goes on, so one that a third of all texts hold costs an entry a
chunk. The entries, packed as byte arrays, are dealt by hash to buckets that tell which
occur in several chunks; only those become rows. Texts that share one
form a group. First each meets one member of the group, and verified links are
contracted; while large groups hold many components, their members meet further random ones;
at last the pairs of a group that are still in different components are
verified, so a large group of near copies costs linear work.

Shingles are compared by 64-bit hashes. Defined cases: words are cut at ASCII white space
and lower-cased for A-Z; a text of fewer words than ``width`` is one shingle; null and
empty texts and those without words have the empty set and are linked. The input must be
deterministic (a file scan or a checkpoint): chunks are named by partition.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import lean, mix, partitions, plan_bytes, power_of_two, slices, staged, window_hashes, word_hashes
from latticework.llm.components import components
from latticework.llm.substring_dedup import _PACKED, _emit, _pack, _unpack

WIDTH = 5
#: The least similarity, as a ratio of whole numbers.
SHARE = (4, 5)
#: One text in ``SAMPLE`` is counted; shingles in over ``FREQUENT`` of those come last in the order, ``MOST`` at most.
SAMPLE, FREQUENT, MOST = 16, 4, 500_000
#: Pairs a member of a group that its components may cost before they are joined by further rounds.
LINEAR = 4
#: Components of a group from which on a round takes part in, and the members that each then meets.
CROWD, MEETINGS = 32, 8
#: A round in which fewer than one in ``GAIN`` of the pairs are similar is the last: the rest meet pair by pair.
GAIN = 20
#: Ids up to which the texts of candidate pairs are found by a broadcast (16 MB).
BROADCAST_IDS = 1_000_000
CHUNK_BYTES = 3 << 20

#: Lower case for A-Z only.
LOWER = bytes(range(65)) + bytes(range(97, 123)) + bytes(range(91, 256))


def shingle_sets(texts: list[bytes], width: int = WIDTH) -> tuple[np.ndarray, np.ndarray]:
    """The distinct shingle hashes of all texts, sorted text by text, as signed numbers; and how many each text has."""
    words, counts = word_hashes([t.translate(LOWER) for t in texts])
    h, starts = window_hashes(words, counts, width)
    doc = np.repeat(np.arange(len(texts)), counts)[starts]
    ends = np.cumsum(counts)
    for i in np.flatnonzero((counts > 0) & (counts < width)).tolist():  # the whole text is the shingle
        one, _ = window_hashes(words[ends[i] - counts[i] : ends[i]], counts[i : i + 1], int(counts[i]))
        h, doc = np.r_[h, one], np.r_[doc, i]
    h = h.view(np.int64)
    order = np.lexsort((h, doc))
    h, doc = h[order], doc[order]
    new = np.r_[True, (h[1:] != h[:-1]) | (doc[1:] != doc[:-1])][: len(h)]
    return h[new], np.bincount(doc[new], minlength=len(texts))


def fingerprints_of(h: np.ndarray, sizes: np.ndarray) -> np.ndarray:
    """The SimHash of each set: the strict majority of its mixed hashes, bit by bit; zero for the empty set."""
    out = np.zeros(len(sizes), np.uint64)
    full = np.flatnonzero(sizes)
    if len(full):
        block, ones = 1 << 17, np.zeros((len(full), 64), np.int64)
        of = np.repeat(np.arange(len(full)), sizes[full])
        mixed = mix(h.view(np.uint64))
        for at in range(0, len(mixed), block):
            part = np.unpackbits(mixed[at : at + block].view(np.uint8).reshape(-1, 8), axis=1, bitorder="little")
            own = of[at : at + block]
            edges = np.flatnonzero(np.r_[True, own[1:] != own[:-1]])
            ones[own[edges]] += np.add.reduceat(part, edges, axis=0, dtype=np.int64)
        out[full] = np.packbits(2 * ones > sizes[full][:, None], axis=1, bitorder="little").view("<u8").ravel()
    return out.view(np.int64)


def prefix_size(n: int, share: tuple[int, int] = SHARE) -> int:
    """How many first elements of a set of ``n`` must meet those of each similar set."""
    return n - -(-share[0] * n // share[1]) + 1


def similar(a: np.ndarray, b: np.ndarray, share: tuple[int, int] = SHARE) -> bool:
    both = len(np.intersect1d(a, b, assume_unique=True))
    return share[1] * both >= share[0] * (len(a) + len(b) - both)


def prefixes(h: np.ndarray, sizes: np.ndarray, last: np.ndarray, share: tuple[int, int] = SHARE) -> tuple[np.ndarray, np.ndarray]:
    """The prefixes of all sets in the common order (those in the sorted ``last`` last), and how long each is; zero stands for the empty set's."""
    doc = np.repeat(np.arange(len(sizes)), sizes)
    late = np.zeros(len(h), bool)
    if len(last) and len(h):
        late = last[np.minimum(np.searchsorted(last, h), len(last) - 1)] == h
    order = np.lexsort((h, late, doc))
    place = np.arange(len(h)) - (np.cumsum(sizes) - sizes)[doc]
    most = sizes - -(-share[0] * sizes // share[1]) + 1
    keep = place < most[doc]
    keys, at = h[order][keep], doc[keep]
    none = np.flatnonzero(sizes == 0)
    if len(none):
        keys, at = np.r_[keys, np.zeros(len(none), np.int64)], np.r_[at, none]
        by = np.argsort(at, kind="stable")
        keys, at = keys[by], at[by]
    return keys, np.bincount(at, minlength=len(sizes))


def _keys(width: int, share: tuple[int, int], last: np.ndarray | None):
    """Kernel (vertex, text) -> (vertex, n, keys): the prefix, or all shingles if ``last`` is None."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "text", 1 << 20):
                h, sizes = shingle_sets([t or b"" for t in part.column("text").to_pylist()], width)
                keys, lengths = (h, sizes) if last is None else prefixes(h, sizes, last, share)
                lists = pa.ListArray.from_arrays(pa.array(np.r_[0, np.cumsum(lengths)], pa.int32()), pa.array(keys, pa.int64()))
                yield pa.RecordBatch.from_arrays([part.column("vertex"), pa.array(sizes, pa.int64()), lists], names=["vertex", "n", "keys"])

    return run


def _blocks(texts: list[bytes], most: int = 1 << 18) -> Iterator[list[bytes]]:
    """Consecutive texts with some ``most`` bytes, so that the arrays of all their shingles stay small."""
    block, size = [], 0
    for text in texts:
        block.append(text)
        size += len(text)
        if size >= most:
            yield block
            block, size = [], 0
    if block:
        yield block


def _chunk_rows(chunk: int, vertex: list[int], texts: list[bytes], width: int, share: tuple[int, int], last: np.ndarray, buckets: int) -> Iterator[tuple]:
    """One chunk's row of its texts (vertex, size, fingerprint, shared elements), and one entry of each element."""
    parts = []
    for block in _blocks(texts):
        h, own = shingle_sets(block, width)
        parts.append((*prefixes(h, own, last, share), own, fingerprints_of(h, own)))
    keys, lengths, sizes, prints = (np.concatenate(column) for column in zip(*parts, strict=True))
    owner = np.repeat(np.arange(len(texts)), lengths).astype(np.int32)
    order = np.argsort(keys, kind="stable")
    keys, owner = keys[order], owner[order]
    new = np.r_[True, keys[1:] != keys[:-1]]
    several = ~(new & np.r_[new[1:], True])
    yield (int(chunk % buckets), chunk, 1, _pack(np.array(vertex, np.int64), sizes.astype(np.int64), prints, keys[several], owner[several]))
    keys, owner = keys[new], owner[new]
    bucket = (mix(keys.view(np.uint64)) % np.uint64(buckets)).astype(np.int64)
    by = np.argsort(bucket, kind="stable")
    edges = np.searchsorted(bucket[by], np.arange(buckets + 1))
    for b in np.flatnonzero(np.diff(edges)).tolist():
        own = by[edges[b] : edges[b + 1]]
        yield (b, chunk, 0, _pack(keys[own], owner[own]))


def _chunks(width: int, share: tuple[int, int], last: np.ndarray, buckets: int, chunk_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seq, size, texts = TaskContext.get().partitionId(), 0, 0, {}

        def flush() -> Iterator[pa.RecordBatch]:
            rows = list(_chunk_rows((part << 24) | seq, list(texts), list(texts.values()), width, share, last, buckets))
            for i in range(0, len(rows), 4096):
                yield _emit(rows[i : i + 4096])

        for batch in batches:
            for rows in slices(batch, "text", 1 << 20):
                for v, t in zip(rows.column(0).to_pylist(), rows.column(1).to_pylist(), strict=True):
                    if v not in texts:
                        texts[v] = t or b""
                        size += len(texts[v]) + 64
                    if size >= chunk_bytes:
                        yield from flush()
                        texts, size, seq = {}, 0, seq + 1
        if texts:
            yield from flush()

    return run


def _meet(key: tuple, table: pa.Table) -> pa.Table:
    """One bucket: the entries that several chunks sent go back to their chunks."""
    out, found = [], []
    for chunk, kind, body in zip(table["chunk"].to_pylist(), table["kind"].to_pylist(), table["body"].to_pylist(), strict=True):
        if kind == 1:
            out.append((0, chunk, 1, body))
        else:
            found.append((chunk, *_unpack(body)))
    if found:
        keys = np.concatenate([k for _, k, _ in found])
        _, inverse, counts = np.unique(keys, return_inverse=True, return_counts=True)
        several, at = counts[inverse] > 1, 0
        for chunk, own, owner in found:
            mine = several[at : at + len(own)]
            at += len(own)
            if mine.any():
                out.append((0, chunk, 0, _pack(own[mine], owner[mine])))
    return pa.Table.from_batches([_emit(out)] if out else [], schema=pa.schema([("bucket", pa.int64()), ("chunk", pa.int64()), ("kind", pa.int32()), ("body", pa.binary())]))


def _resolve(key: tuple, table: pa.Table) -> pa.Table:
    """One chunk: (fp, key, vertex, n) of its texts (null key) and of its shared elements (null fp)."""
    parts, vertex = [], None
    for kind, body in zip(table["kind"].to_pylist(), table["body"].to_pylist(), strict=True):
        if kind == 1:
            vertex, sizes, prints, *local = _unpack(body)
            parts.append(local)
        else:
            parts.append(_unpack(body))
    if vertex is None:
        vertex = sizes = prints = np.zeros(0, np.int64)
    keys, owner = (np.concatenate([p[i] for p in parts]) for i in (0, 1))
    order = np.lexsort((owner, keys))  # an element may come from the chunk itself and from its bucket
    keys, owner = keys[order], owner[order]
    new = np.r_[True, (keys[1:] != keys[:-1]) | (owner[1:] != owner[:-1])][: len(keys)]
    keys, owner = keys[new], owner[new]
    a, b = len(vertex), len(keys)
    return pa.table(
        {
            "fp": pa.array(np.r_[prints, np.zeros(b, np.int64)], mask=np.arange(a + b) >= a),
            "key": pa.array(np.r_[np.zeros(a, np.int64), keys], mask=np.arange(a + b) < a),
            "vertex": pa.array(np.r_[vertex, vertex[owner]]),
            "n": pa.array(np.r_[sizes, sizes[owner]]),
        }
    )


def shared_elements(docs: DataFrame, last: np.ndarray, width: int = WIDTH, share: tuple[int, int] = SHARE, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """(fp, key, vertex, n): the fingerprint of each text (null key), and each prefix element that several texts share (null fp).

    Copies in several chunks repeat their rows.
    """
    buckets = power_of_two(max(plan_bytes(docs) / (4 << 20), 4 * partitions(docs.sparkSession)), 128, 1 << 16)
    packed = vertices(docs).mapInArrow(lean(_chunks(width, share, last, buckets, chunk_bytes)), _PACKED)
    return packed.groupBy("bucket").applyInArrow(_meet, _PACKED).groupBy("chunk").applyInArrow(_resolve, "fp long, key long, vertex long, n long")


def may_be_similar(a: np.ndarray, b: np.ndarray, n_a: int, n_b: int, last: np.ndarray, share: tuple[int, int] = SHARE) -> bool:
    """Whether two prefixes allow it: up to the earlier of their ends both sets are in sight, behind it they may agree."""
    both = np.r_[a, b]
    late = last[np.minimum(np.searchsorted(last, both), len(last) - 1)] == both if len(last) else np.zeros(len(both), bool)
    order = np.lexsort((both, late))
    ranked = both[order]
    of_a = order < len(a)
    # The earlier end: the place behind which one of the two has no element in sight.
    end = min(np.flatnonzero(of_a)[-1], np.flatnonzero(~of_a)[-1])
    if end + 1 < len(ranked) and ranked[end + 1] == ranked[end]:
        end += 1
    seen_a = int(of_a[: end + 1].sum())
    common = int((ranked[1 : end + 1] == ranked[:end]).sum())
    most = common + min(n_a - seen_a, n_b - (end + 1 - seen_a))
    return share[1] * most >= share[0] * (n_a + n_b - most)


def _sift(last: np.ndarray, share: tuple[int, int]):
    """Kernel (a, b, n_a, n_b, keys_a, keys_b) -> (a, b) of the pairs whose prefixes allow ``share``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes = [batch.column(c).to_pylist() for c in ("n_a", "n_b")]
            keys = [[k.values.to_numpy() for k in batch.column(c)] for c in ("keys_a", "keys_b")]
            keep = pa.array([(not n and not m) or bool(n and m and may_be_similar(x, y, n, m, last, share)) for x, y, n, m in zip(*keys, *sizes, strict=True)], pa.bool_())
            yield batch.select(["a", "b"]).filter(keep)

    return run


def _verify(width: int, share: tuple[int, int]):
    """Kernel (a, b, a_text, b_text) -> (a, b) of the pairs that reach ``share``."""

    def sets(texts: list) -> list[np.ndarray]:
        h, sizes = shingle_sets([t or b"" for t in texts], width)
        return np.split(h, np.cumsum(sizes)[:-1])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in slices(batch, "a_text", 1 << 20):
                left, right = (sets(part.column(c).to_pylist()) for c in ("a_text", "b_text"))
                keep = pa.array([similar(x, y, share) for x, y in zip(left, right, strict=True)], pa.bool_())
                yield part.select(["a", "b"]).filter(keep)

    return run


KEYS = "vertex long, n long, keys array<long>"


def vertices(docs: DataFrame) -> DataFrame:
    """(vertex, text as bytes) of every row; equal texts are one vertex."""
    own = docs.select(F.coalesce("text", F.lit("")).alias("text"))
    return own.select(F.xxhash64("text").alias("vertex"), F.col("text").cast("binary"))


def _only(rows: DataFrame, pairs: DataFrame) -> DataFrame:
    """The rows whose vertex is in a pair; ids of a checked size are broadcast, so that no texts are exchanged for it."""
    ids = pairs.select(F.col("a").alias("vertex")).unionAll(pairs.select("b"))
    if 2 * pairs.count() <= BROADCAST_IDS:
        return rows.join(F.broadcast(ids), "vertex", "left_semi")
    ids = staged(ids.distinct())
    return rows.join(F.broadcast(ids) if ids.count() <= BROADCAST_IDS else ids, "vertex", "left_semi")


def _linked(docs: DataFrame, pairs: DataFrame, last: np.ndarray, width: int, share: tuple[int, int]) -> DataFrame:
    """The staged pairs (a, b) of vertices whose sets are similar; only those that their prefixes allow read texts."""
    sets = staged(_only(vertices(docs), pairs).mapInArrow(lean(_keys(width, share, last)), KEYS).dropDuplicates(["vertex"]))
    for side in ("a", "b"):
        pairs = pairs.join(sets.select(F.col("vertex").alias(side), F.col("n").alias(f"n_{side}"), F.col("keys").alias(f"keys_{side}")), side)
    pairs = staged(pairs.select("a", "b", "n_a", "n_b", "keys_a", "keys_b").mapInArrow(lean(_sift(last, share)), "a long, b long"))
    texts = _only(vertices(docs), pairs).dropDuplicates(["vertex"])
    both = pairs.join(texts.select(F.col("vertex").alias("a"), F.col("text").alias("a_text")), "a").join(texts.select(F.col("vertex").alias("b"), F.col("text").alias("b_text")), "b")
    return staged(both.select("a", "b", "a_text", "b_text").mapInArrow(lean(_verify(width, share)), "a long, b long"))


def _ordered(pairs: DataFrame) -> DataFrame:
    return pairs.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct()


def _near(n: str, m: str, share: tuple[int, int]):
    """Whether the sizes of two sets allow ``share``."""
    return (F.col(n) * share[1] >= F.col(m) * share[0]) & (F.col(m) * share[1] >= F.col(n) * share[0])


def _fingerprint_pairs(prints: DataFrame) -> DataFrame:
    """(a, b): vertices of one fingerprint with its first, and the first ones of linked fingerprints."""
    from latticework.llm.simhash import links

    first = staged(prints.groupBy("fp").agg(F.min("vertex").alias("vertex")))
    same = prints.select("fp", F.col("vertex").alias("a")).join(first.withColumnRenamed("vertex", "b"), "fp").where("a <> b").select("a", "b")
    return same.unionAll(links(first))


def similar_texts(docs: DataFrame, width: int = WIDTH, share: tuple[int, int] = SHARE, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """(vertex, component) of the texts with a similar other text; a vertex is ``xxhash64`` of the text ('' for null)."""
    some = vertices(docs).where(F.pmod("vertex", F.lit(SAMPLE)) == 0).mapInArrow(lean(_keys(width, share, None)), KEYS).dropDuplicates(["vertex"])
    counted = some.select(F.explode("keys").alias("key")).groupBy("key").count().where(F.col("count") > FREQUENT)
    last = np.sort(np.array([r[0] for r in counted.orderBy(F.desc("count"), "key").limit(MOST).collect()], np.int64))
    elements = staged(shared_elements(docs, last, width, share, chunk_bytes))
    prints = elements.where("key is null").select("fp", "vertex").distinct()
    shared = staged(elements.where("key is not null").select("key", "vertex", "n").distinct())
    # One member of each group, another one in each quarter of the groups.
    heads = shared.groupBy("key").agg(F.min_by(F.struct("vertex", "n"), F.xxhash64("vertex", F.pmod("key", F.lit(4)))).alias("head")).select("key", F.col("head.vertex").alias("head"), F.col("head.n").alias("m"))
    by_element = shared.join(heads, "key").where(_near("n", "m", share)).select(F.col("vertex").alias("a"), F.col("head").alias("b"))
    found = _linked(docs, staged(_ordered(_fingerprint_pairs(prints).unionAll(by_element))), last, width, share)
    gain, round_ = True, 0
    while True:
        parts = staged(components(found))
        placed = shared.join(F.broadcast(parts) if parts.count() <= BROADCAST_IDS else parts, "vertex", "left").select("key", "vertex", "n", F.coalesce("component", "vertex").alias("c"))
        # The largest component of each group meets the others; these meet each other.
        sizes = placed.groupBy("key", "c").count().groupBy("key").agg(F.count(F.lit(1)).alias("parts"), F.max_by("c", F.struct("count", "c")).alias("top"), F.sum("count").alias("members"), F.max("count").alias("most"))
        mixed = staged(placed.join(sizes.where("parts > 1"), "key"))
        rows, work = mixed.agg(F.count(F.lit(1)), F.coalesce(F.sum(F.when(F.col("c") != F.col("top"), F.col("members"))), F.lit(0))).first()
        if work <= LINEAR * rows or not gain:
            break
        # Still many components in large groups: every member meets other random ones, so that these grow together first.
        round_ += 1
        crowd = mixed.where(F.col("parts") > CROWD)
        some = [F.min_by(F.struct("vertex", "n", "c"), F.xxhash64("vertex", F.lit(round_ * CROWD + i))) for i in range(MEETINGS)]
        heads = crowd.groupBy("key").agg(F.array(*some).alias("heads")).select("key", F.explode(F.array_distinct("heads")).alias("head"))
        met = crowd.join(heads, "key").where(F.col("c") != F.col("head.c")).withColumn("m", F.col("head.n")).where(_near("n", "m", share))
        tried = staged(_ordered(met.select(F.col("vertex").alias("a"), F.col("head.vertex").alias("b"))))
        fresh = _linked(docs, tried, last, width, share)
        gain = GAIN * fresh.count() > tried.count()
        found = found.unionAll(fresh)
    a, b = mixed.where("c <> top").alias("a"), mixed.alias("b")
    once = (F.col("b.c") == F.col("b.top")) | (F.col("a.vertex") < F.col("b.vertex"))
    met = a.join(b, (F.col("a.key") == F.col("b.key")) & (F.col("a.c") != F.col("b.c")) & _near("a.n", "b.n", share) & once)
    # Every element that a pair shares in sight is one row here. One of the two sets is in sight to the end of
    # its prefix, so besides these they agree in what lies behind one of the prefixes at most.
    ends = [F.when(F.col("a.vertex") < F.col("b.vertex"), F.struct(F.col(f"{x}.vertex"), F.col(f"{x}.n"))).otherwise(F.struct(F.col(f"{y}.vertex"), F.col(f"{y}.n"))) for x, y in ("ab", "ba")]
    counted = met.select(ends[0].alias("x"), ends[1].alias("y")).groupBy("x", "y").agg(F.count(F.lit(1)).alias("common"))
    most = F.col("common") + F.greatest(*(F.ceil(F.col(c)["n"] * share[0] / share[1]) for c in "xy")) - 1
    may = most * share[1] >= (F.col("x")["n"] + F.col("y")["n"] - most) * share[0]
    rest = counted.where(may).select(F.col("x")["vertex"].alias("a"), F.col("y")["vertex"].alias("b"))
    return components(found.unionAll(_linked(docs, staged(rest), last, width, share)))
