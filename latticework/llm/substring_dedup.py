"""Substring dedup: remove every word covered by a token window that also starts earlier.

Every window of ``width`` words gets a rolling hash. Map tasks combine the windows
of a chunk of documents: of equal windows only the earliest goes on, all others are
repeats already. So a passage that a third of all documents share costs one entry a
chunk, not one a document. The entries, packed as byte arrays, are dealt by hash to
buckets, where windows of several chunks meet and all but the earliest are repeats.
The repeats return to their chunk, grow to word intervals and merge to maximal ones.

Earlier means a smaller ``doc_id`` or, in one document, a smaller start. Two
different windows pass for equal with a chance of 2**-64 a pair.

Defined cases: a null text has no words; a null ``doc_id`` is left whole and makes
nothing else a repeat; rows that repeat both id and text get equal results; rows
that share an id but not the text are judged each by itself; extra columns are
ignored; an empty table gives an empty result. The input must be deterministic (a
file scan or a checkpoint): chunks are named by partition.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import partitions, plan_bytes, power_of_two, window_hashes, word_hashes

WIDTH = 20
CHUNK_BYTES = 12 << 20

_PACKED = "bucket long, chunk long, kind int, body binary"
_SPANS = "doc_id long, text_key long, spans binary"


def _pack(*arrays: np.ndarray) -> bytes:
    """Arrays as one compressed body; byte planes are split so that small numbers shrink."""
    parts = []
    for a in arrays:
        plane = a.view(np.uint8).reshape(len(a), a.itemsize).T.tobytes() if len(a) else b""
        parts += [np.array([ord(a.dtype.char), len(a)], np.int64).tobytes(), plane]
    return zlib.compress(b"".join(parts), 1)


def _unpack(body: bytes) -> list[np.ndarray]:
    raw, at, out = zlib.decompress(body), 0, []
    while at < len(raw):
        char, n = np.frombuffer(raw, np.int64, 2, at)
        kind = np.dtype(chr(char))
        at += 16
        plane = np.frombuffer(raw, np.uint8, n * kind.itemsize, at).reshape(kind.itemsize, n)
        out.append(np.ascontiguousarray(plane.T).view(kind).ravel() if n else np.zeros(0, kind))
        at += n * kind.itemsize
    return out


def _earliest(h: np.ndarray, doc: np.ndarray, pos: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Order by (hash, doc, pos), and which entries of it are the earliest of their hash."""
    order = np.lexsort((pos, doc, h))
    hs, ds, ps = h[order], doc[order], pos[order]
    new = np.r_[True, hs[1:] != hs[:-1]][: len(hs)]
    head = np.maximum.accumulate(np.where(new, np.arange(len(hs)), 0))
    return order, (ds == ds[head]) & (ps == ps[head])


def _chunk_rows(chunk: int, ids: list, keys: list, texts: list, width: int, buckets: int) -> Iterator[tuple]:
    first = {}
    for i, k in enumerate(zip(ids, keys, strict=True)):
        first.setdefault(k, i)
    use = sorted(first.values(), key=lambda i: ids[i])
    words, counts = word_hashes([texts[i] for i in use])
    h, starts = window_hashes(words, counts, width)
    if not len(h):
        return
    offsets = np.cumsum(np.r_[0, counts])
    of = np.repeat(np.arange(len(use)), counts)[starts].astype(np.int32)
    id_of = np.array([ids[i] for i in use], np.int64)
    pos = (starts - offsets[of]).astype(np.int32)
    if len(np.unique(id_of)) == len(id_of):  # already in (doc, pos) order: a stable sort by hash will do
        order = np.argsort(h, kind="stable")
        hs = h[order]
        lead = np.r_[True, hs[1:] != hs[:-1]]
    else:
        order, lead = _earliest(h, id_of[of], pos)
    send = np.sort(order[lead])
    known = np.sort(order[~lead])
    yield (int(chunk % buckets), chunk, 1, _pack(id_of, np.array([keys[i] for i in use], np.int64), offsets.astype(np.int32), np.diff(starts[known], prepend=0).astype(np.int32)))
    bucket = (h[send] % np.uint64(buckets)).astype(np.int64)
    by = np.argsort(bucket, kind="stable")
    edges = np.searchsorted(bucket[by], np.arange(buckets + 1))
    for b in np.flatnonzero(np.diff(edges)):
        own = send[by[edges[b] : edges[b + 1]]]
        docs, doc_no = np.unique(of[own], return_inverse=True)
        yield (int(b), chunk, 0, _pack(h[own], np.diff(starts[own], prepend=0).astype(np.int32), np.diff(doc_no, prepend=0).astype(np.uint16), np.diff(id_of[docs], prepend=0), offsets[docs].astype(np.int32)))


def _emit(rows: list[tuple]) -> pa.RecordBatch:
    cols = list(zip(*rows, strict=True))
    return pa.RecordBatch.from_arrays([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.int32()), pa.array(cols[3], pa.binary())], names=["bucket", "chunk", "kind", "body"])


def _windows(width: int, buckets: int, chunk_bytes: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        part, seq, size = TaskContext.get().partitionId(), 0, 0
        ids, keys, texts = [], [], []

        def flush():
            rows = list(_chunk_rows((part << 24) | seq, ids, keys, texts, width, buckets))
            for i in range(0, len(rows), 4096):
                yield _emit(rows[i : i + 4096])

        for batch in batches:
            for d, k, t in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), batch.column(2).to_pylist(), strict=True):
                ids.append(d)
                keys.append(k)
                texts.append(t)
                size += len(t)
                if size >= chunk_bytes:
                    yield from flush()
                    ids, keys, texts, size, seq = [], [], [], 0, seq + 1
        if ids:
            yield from flush()

    return run


def _meet(key: tuple, table: pa.Table) -> pa.Table:
    """One bucket: where windows of several chunks are equal, all but the earliest are repeats."""
    out, h, doc, pos, at, source = [], [], [], [], [], []
    for chunk, kind, body in zip(table["chunk"].to_pylist(), table["kind"].to_pylist(), table["body"].to_pylist(), strict=True):
        if kind == 1:
            out.append((0, chunk, 1, body))
            continue
        hash_, step, doc_step, id_step, offset = _unpack(body)
        start, no = np.cumsum(step.astype(np.int64)), np.cumsum(doc_step.astype(np.int64))
        h.append(hash_)
        at.append(start)
        doc.append(np.cumsum(id_step)[no])
        pos.append(start - offset[no])
        source.append(np.full(len(hash_), len(source)))
        out.append((0, chunk, 0, b""))
    if h:
        order, lead = _earliest(np.concatenate(h), np.concatenate(doc), np.concatenate(pos))
        late = order[~lead]
        start, src = np.concatenate(at)[late], np.concatenate(source)[late]
        places, n = {}, 0
        for i, row in enumerate(out):
            if row[2] == 0:
                places[n] = i
                n += 1
        by = np.lexsort((start, src))
        start, src = start[by], src[by]
        edges = np.searchsorted(src, np.arange(n + 1))
        for s in range(n):
            own = start[edges[s] : edges[s + 1]]
            i = places[s]
            out[i] = (0, out[i][1], 0, _pack(np.diff(own, prepend=0).astype(np.int32)) if len(own) else b"")
    out = [x for x in out if x[2] == 1 or x[3]]
    return pa.Table.from_batches([_emit(out)] if out else [], schema=pa.schema([("bucket", pa.int64()), ("chunk", pa.int64()), ("kind", pa.int32()), ("body", pa.binary())]))


def _spans(width: int):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        """One chunk: all its repeated windows, as maximal word intervals of each document."""
        late, ids = [], np.zeros(0, np.int64)
        for kind, body in zip(table["kind"].to_pylist(), table["body"].to_pylist(), strict=True):
            if kind == 1:
                ids, keys, offsets, step = _unpack(body)
            else:
                (step,) = _unpack(body)
            late.append(np.cumsum(step.astype(np.int64)))
        starts = np.unique(np.concatenate(late))
        rows = []
        if len(starts) and len(ids):
            of = np.searchsorted(offsets, starts, side="right") - 1
            new = np.r_[True, (np.diff(starts) > width) | (np.diff(of) != 0)]
            lead = np.flatnonzero(new)
            last = np.r_[lead[1:], len(starts)] - 1
            begin, end, doc = starts[lead] - offsets[of[lead]], starts[last] + width - offsets[of[lead]], of[lead]
            edges = np.searchsorted(doc, np.arange(len(ids) + 1))
            for d in np.flatnonzero(np.diff(edges)):
                own = slice(edges[d], edges[d + 1])
                rows.append((int(ids[d]), int(keys[d]), np.stack([begin[own], end[own]], 1).astype(np.int64).tobytes()))
        cols = list(zip(*rows, strict=True)) or [(), (), ()]
        return pa.table([pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int64()), pa.array(cols[2], pa.binary())], names=["doc_id", "text_key", "spans"])

    return run


def removal_spans(docs: DataFrame, width: int = WIDTH, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """(doc_id, text_key, spans): the word intervals to remove, as pairs of 64-bit numbers.

    ``text_key`` is ``xxhash64(text)``; documents that lose nothing have no row.
    """
    buckets = power_of_two(max(plan_bytes(docs) / (4 << 20), 4 * partitions(docs.sparkSession)), 128, 1 << 16)
    rows = docs.where("doc_id is not null and text is not null").select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_key"), F.col("text").cast("binary").alias("text"))
    packed = rows.mapInArrow(_windows(width, buckets, chunk_bytes), _PACKED)
    met = packed.groupBy("bucket").applyInArrow(_meet, _PACKED)
    return met.groupBy("chunk").applyInArrow(_spans(width), _SPANS)


def _cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        words_n, removed_n, kept_texts = [], [], []
        for text, spans in zip(batch.column("text").to_pylist(), batch.column("spans").to_pylist(), strict=True):
            words = (text or b"").split()
            n = len(words)
            if spans:
                kept, at = [], 0
                for begin, end in np.frombuffer(spans, np.int64).reshape(-1, 2).tolist():
                    kept += words[at:begin]
                    at = end
                words = kept + words[at:]
            words_n.append(n)
            removed_n.append(n - len(words))
            kept_texts.append(b" ".join(words))
        yield pa.RecordBatch.from_arrays([batch.column("doc_id"), pa.array(words_n, pa.int64()), pa.array(removed_n, pa.int64()), pa.array(kept_texts, pa.binary()).cast(pa.string())], names=["doc_id", "n_words", "n_removed", "text"])


def remove_repeats(docs: DataFrame, width: int = WIDTH, chunk_bytes: int = CHUNK_BYTES) -> DataFrame:
    """(doc_id, n_words, n_removed, text): every document with its repeated words removed."""
    spans = removal_spans(docs, width, chunk_bytes)
    rows = docs.select(F.col("doc_id").cast("long"), F.xxhash64("text").alias("text_key"), F.col("text").cast("binary").alias("text"))
    return rows.join(spans, ["doc_id", "text_key"], "left").mapInArrow(_cut, "doc_id long, n_words long, n_removed long, text string")


def digest(result: DataFrame) -> DataFrame:
    """What the query returns: the kept text as a SHA-256."""
    return result.select("doc_id", "n_words", "n_removed", F.sha2(F.col("text"), 256).alias("kept_sha256"))
