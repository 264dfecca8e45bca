"""Token-id output: best-fit-decreasing packing of documents into fixed-length rows.

Documents become ids, each ended by a separator id; those beyond the row length are
cut losslessly into pieces. Pieces are dealt by hash to groups of bounded size. In a
group they are placed longest first, each into the fullest row that still holds it;
a segment tree over the free capacities finds that row in logarithmic time. A row
comes out as a padded id matrix row, cumulative segment lengths and positions that
restart at each segment, all little-endian binary, ready to be written.

Defined cases: a null or empty text is one separator; a null ``doc_id`` is packed
and stays null; repeated rows are packed as often as they occur; extra columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

import zlib
from collections import Counter
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import slices, text_bytes
from latticework.llm.tokens import encoder

ROW = 2048
SEPARATOR = 0
#: Bytes of text in a group (a token is at least a byte, and two bytes as an id), and packed rows in one Arrow batch.
GROUP_BYTES = 8 << 20
EMIT_ROWS = 256


class FreeCapacity:
    """Open rows by free capacity, with a segment tree that counts rows at each capacity."""

    def __init__(self, capacity: int):
        self.leaves = 1 << capacity.bit_length()
        self.tree = [0] * (2 * self.leaves)
        self.rows: list[list[int]] = [[] for _ in range(capacity + 1)]

    def _add(self, free: int, by: int) -> None:
        node = self.leaves + free
        while node:
            self.tree[node] += by
            node >>= 1

    def put(self, free: int, row: int) -> None:
        self.rows[free].append(row)
        self._add(free, 1)

    def take(self, need: int) -> tuple[int, int] | None:
        """The fullest row with at least ``need`` free: (free, row), removed from the tree."""
        node, tree = self.leaves + need, self.tree
        while not tree[node]:
            while node & 1:  # a right child: the next larger capacities are up and to the right
                node >>= 1
                if node <= 1:
                    return None
            node += 1
            if node & (node - 1) == 0:  # stepped past the last node of the level
                return None
        while node < self.leaves:
            node *= 2
            if not tree[node]:
                node += 1
        free = node - self.leaves
        self._add(free, -1)
        return free, self.rows[free].pop()


def best_fit_decreasing(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Row number and offset of each piece."""
    row, offset, free, n = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64), FreeCapacity(capacity), 0
    for i in np.argsort(-lengths, kind="stable").tolist():
        need = int(lengths[i])
        got = free.take(need)
        if got is None:
            got, n = (capacity, n), n + 1
        row[i], offset[i] = got[1], capacity - got[0]
        if got[0] > need:
            free.put(got[0] - need, got[1])
    return row, offset


def _pieces(path: str | None, capacity: int, with_ids: bool):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode, end = encoder(path), SEPARATOR.to_bytes(2, "little")
        met: Counter = Counter()  # how often this task has met a row; only repeated rows are told apart by it
        for batch in (part for whole in batches for part in slices(whole, "text", 4 << 20)):
            doc, piece, start, length, crc, copy, body = [], [], [], [], [], [], []
            for d, text in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                ids = encode(text or b"") + end
                n = len(ids) // 2
                row = hash((d, ids))
                met[row] += 1
                for p, s in enumerate(range(0, n, capacity)):
                    own = ids[2 * s : 2 * (s + capacity)]
                    doc.append(d)
                    piece.append(p)
                    start.append(s)
                    length.append(len(own) // 2)
                    crc.append(zlib.crc32(np.frombuffer(own, "<u2").astype("<u4").tobytes()))
                    copy.append(met[row] - 1)
                    if with_ids:
                        body.append(own)
            cols = [pa.array(doc, pa.int64()), pa.array(piece, pa.int32()), pa.array(start, pa.int64()), pa.array(length, pa.int64()), pa.array(crc, pa.int64()), pa.array(copy, pa.int64())]
            names = ["doc_id", "piece", "start", "length", "ids_crc32", "copy"]
            if with_ids:
                cols, names = [*cols, pa.array(body, pa.binary())], [*names, "ids"]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return run


def token_pieces(docs: DataFrame, path: str | None = None, capacity: int = ROW, with_ids: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, copy[, ids]): documents as ids, cut at the row length.

    ``ids`` holds unsigned 16-bit numbers (the vocabulary has fewer than 65,536 entries).
    ``copy`` numbers equal rows within a task, so that many of them do not fall into one
    group; it is the same in whatever order a task reads its rows.
    """
    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, copy long" + ", ids binary" * with_ids
    return docs.select(F.col("doc_id").cast("long"), F.col("text").cast("binary")).mapInArrow(_pieces(path, capacity, with_ids), schema)


def _matrices(row: np.ndarray, offset: np.ndarray, lengths: np.ndarray, docs: pa.Array, pieces: pa.Array, ids: pa.Array, first: int, capacity: int, pad: int) -> Iterator[pa.RecordBatch]:
    """Packed rows in order of their numbers, ``EMIT_ROWS`` at a time, from the placed pieces."""
    order = np.lexsort((offset, row))
    if not len(order):
        return
    bounds, body = (np.frombuffer(b, t) for b, t in zip(ids.buffers()[1:], ("<i4", "<u2"), strict=True))
    bounds = bounds[ids.offset : ids.offset + len(ids) + 1] // 2
    n_rows = int(row.max()) + 1
    for low in range(0, n_rows, EMIT_ROWS):
        high = min(n_rows, low + EMIT_ROWS)
        own = order[slice(*np.searchsorted(row[order], [low, high]))]
        tokens = np.full((high - low, capacity), pad, "<u2")
        # A position counts from the start of its segment; the padding is a segment of its own.
        starts = np.zeros((high - low, capacity), np.int64)
        for m, r, o, n, at in zip(own.tolist(), (row[own] - low).tolist(), offset[own].tolist(), lengths[own].tolist(), bounds[own].tolist(), strict=True):
            tokens[r, o : o + n] = body[at : at + n]
            starts[r, o] = o
        used = np.bincount(row[own] - low, lengths[own], high - low).astype(np.int64)
        short = np.flatnonzero(used < capacity)
        starts[short, used[short]] = used[short]
        positions = (np.arange(capacity) - np.maximum.accumulate(starts, axis=1)).astype("<u2")
        edges = np.searchsorted(row[own] - low, np.arange(high - low + 1)).astype(np.int32)
        ends = np.insert(offset[own] + lengths[own], edges[:-1], 0)
        member = pa.array(own)
        yield pa.RecordBatch.from_arrays(
            [
                pa.array(np.arange(first + low, first + high)),
                pa.array(used.astype(np.int32)),
                pa.ListArray.from_arrays(edges, docs.take(member)),
                pa.ListArray.from_arrays(edges, pieces.take(member)),
                pa.ListArray.from_arrays(edges + np.arange(len(edges), dtype=np.int32), pa.array(ends.astype(np.int32))),
                pa.array([t.tobytes() for t in tokens], pa.binary()),
                pa.array([p.tobytes() for p in positions], pa.binary()),
            ],
            names=["sequence_id", "n_tokens", "doc_ids", "pieces", "cu_seqlens", "token_ids", "position_ids"],
        )


def _rows(capacity: int, pad: int):
    def run(key: tuple[pa.Scalar, ...], batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        table = pa.Table.from_batches(batches).combine_chunks()
        columns = {name: (c.chunk(0) if c.num_chunks else c.combine_chunks()) for name, c in zip(table.column_names, table.columns, strict=True)}
        lengths = columns["length"].to_numpy()
        row, offset = best_fit_decreasing(lengths, capacity)
        yield from _matrices(row, offset, lengths, columns["doc_id"], columns["piece"], columns["ids"], int(key[0].as_py()) << 32, capacity, pad)

    return run


ROWS = "sequence_id long, n_tokens int, doc_ids array<long>, pieces array<int>, cu_seqlens array<int>, token_ids binary, position_ids binary"


def pack_rows(docs: DataFrame, path: str | None = None, capacity: int = ROW, pad: int = SEPARATOR, group_bytes: int = GROUP_BYTES) -> DataFrame:
    """Packed rows: ids and positions as 16-bit matrices' rows, with cumulative segment lengths.

    Groups are sized by the texts' own bytes, not by their compressed files, so a task
    holds some ``group_bytes`` of ids at most, whatever the table's format.
    """
    groups = max(1, -(-text_bytes(docs) // group_bytes))
    pieces = token_pieces(docs, path, capacity, with_ids=True)
    dealt = pieces.withColumn("pack_group", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", "copy"), F.lit(groups)))
    return dealt.select("pack_group", "doc_id", "piece", "length", "ids").groupBy("pack_group").applyInArrow(_rows(capacity, pad), ROWS)


def write_rows(rows: DataFrame, path: str) -> None:
    """Write packed rows as Parquet: one matrix row, its segment bounds and its positions a record."""
    rows.write.mode("overwrite").parquet(path)
