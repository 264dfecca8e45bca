"""Wide rows as bit columns: frequent item sets by intersecting the items' rows, level by level.

Rows of any number of items are cut into chunks, and a chunk keeps for each item one bit a row. A
set's rows in a chunk are the AND of its items' bits; weights are kept as binary digits, so a
support is a few population counts. A level is one pass over all chunks, whatever the rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from itertools import groupby

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.plans.staging import LOCAL_ROWS, staged

#: Rows of a chunk (a multiple of 64), and candidate sets of one level that the driver and each task may hold.
CHUNK, MOST_CANDIDATES = 65_536, 250_000

_SCHEMA = "n long, items array<long>, counts array<long>, bits array<binary>, digits array<binary>"


def _pack(marks: np.ndarray) -> np.ndarray:
    return np.packbits(marks, axis=-1, bitorder="little")


def _chunk(items: pa.ListArray, weights: np.ndarray) -> dict:
    """One row of bit columns; an item of few rows is kept as their places, which are shorter then."""
    n = len(items)
    width = -(-n // 64) * 64
    at = pa.compute.list_parent_indices(items).to_numpy()
    codes = items.flatten().dictionary_encode()
    known = codes.indices.is_valid().to_numpy(zero_copy_only=False)
    code, row = codes.indices.drop_null().to_numpy(), at[known]
    order = np.argsort(code.astype(np.uint16) if len(codes.dictionary) <= 1 << 16 else code, kind="stable")
    code, row = code[order], row[order]
    ends = np.searchsorted(code, np.arange(len(codes.dictionary) + 1))
    counts, bits = [], []
    for low, high in zip(ends[:-1], ends[1:], strict=True):
        if 32 * (high - low) < width:
            own = np.unique(row[low:high])  # an item may stand twice in a row
            counts.append(int(weights[own].sum()))
            bits.append(own.astype("<u4").tobytes())
        else:
            marks = np.zeros(width, bool)
            marks[row[low:high]] = True
            counts.append(int(weights[marks[:n]].sum()))
            bits.append(_pack(marks).tobytes())
    digits = []
    for p in range(int(weights.max(initial=0)).bit_length()):
        marks = np.zeros(width, bool)
        marks[:n] = weights >> p & 1
        digits.append(_pack(marks).tobytes())
    return {"n": int(weights.sum()), "items": codes.dictionary.to_pylist(), "counts": counts, "bits": bits, "digits": digits}


def _columns(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    shape = pa.schema([("n", pa.int64()), ("items", pa.list_(pa.int64())), ("counts", pa.list_(pa.int64())), ("bits", pa.list_(pa.binary())), ("digits", pa.list_(pa.binary()))])

    def made(parts: list) -> pa.RecordBatch:
        own = pa.Table.from_batches(parts).combine_chunks()
        items = own["items"].combine_chunks()
        return pa.RecordBatch.from_pylist([_chunk(items, own["weight"].to_numpy())], schema=shape)

    held, rows = [], 0
    for batch in batches:
        while batch.num_rows:
            part = batch.slice(0, CHUNK - rows)
            batch = batch.slice(part.num_rows)
            held, rows = [*held, part], rows + part.num_rows
            if rows == CHUNK:
                yield made(held)
                held, rows = [], 0
    if rows:
        yield made(held)


def bit_columns(rows: DataFrame, items: str, weight: str | None = None) -> DataFrame:
    """(n, items, counts, bits, digits), one row a chunk, staged: the rows' plan runs once."""
    own = F.lit(1) if weight is None else F.col(weight)
    return staged(rows.select(F.col(items).cast("array<long>").alias("items"), own.cast("long").alias("weight")).where("weight > 0").mapInArrow(_columns, _SCHEMA))


def n_rows(columns: DataFrame) -> int:
    return columns.agg(F.coalesce(F.sum("n"), F.lit(0))).first()[0]


def _count(items: np.ndarray, sets: np.ndarray):
    """(id, cnt) of a partition's chunks for ``sets``: rows of places in the sorted ``items``, in order, so that equal beginnings meet once."""
    starts = np.flatnonzero(np.r_[True, (sets[1:, :-1] != sets[:-1, :-1]).any(axis=1)]) if len(sets) else np.zeros(0, int)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = np.zeros(len(sets), np.int64)
        for batch in batches:
            for chunk in batch.to_pylist():
                digits = [np.frombuffer(d, "<u8") for d in chunk["digits"]]
                width = len(digits[0]) * 64
                columns = np.zeros((len(items), width // 64), "<u8")
                for i, b in zip(chunk["items"], chunk["bits"], strict=True):
                    k = np.searchsorted(items, i)
                    if k == len(items) or items[k] != i:
                        continue
                    if len(b) * 8 < width:
                        marks = np.zeros(width, bool)
                        marks[np.frombuffer(b, "<u4")] = True
                        b = _pack(marks).tobytes()
                    columns[k] = np.frombuffer(b, "<u8")
                for low, high in zip(starts, [*starts[1:], len(sets)], strict=True):
                    first = np.bitwise_and.reduce(columns[sets[low, :-1]], axis=0)
                    for p, d in enumerate(digits):
                        both = columns[sets[low:high, -1]] & (first & d)
                        found[low:high] += np.bitwise_count(both).sum(axis=1, dtype=np.int64) << p
        ids = np.flatnonzero(found)
        yield pa.RecordBatch.from_arrays([pa.array(ids, pa.int64()), pa.array(found[ids], pa.int64())], ["id", "cnt"])

    return run


def _candidates(level: np.ndarray) -> np.ndarray | None:
    """Sets one larger, in order, all of whose subsets one smaller are in ``level`` (in order); none if the joins alone are too many."""
    k = level.shape[1]
    groups = [(g, [int(x[-1]) for x in own]) for g, own in groupby(level, key=lambda x: tuple(x[:-1].tolist()))]
    if sum(len(x) * (len(x) - 1) // 2 for _, x in groups) > MOST_CANDIDATES:
        return None
    known = set(map(tuple, level.tolist()))
    longer = ((*g, x, y) for g, last in groups for i, x in enumerate(last) for y in last[i + 1 :])
    kept = [s for s in longer if all(s[:p] + s[p + 1 :] in known for p in range(k - 1))]
    return np.array(kept, np.int64).reshape(len(kept), k + 1)


def frequent_sets(columns: DataFrame, least: int) -> DataFrame | None:
    """(items array, support_cnt) of all sets that hold at least ``least`` (1 or more) rows; none if a level has too many candidates."""
    spark = columns.sparkSession
    singles = columns.select(F.explode(F.arrays_zip("items", "counts")).alias("x")).groupBy("x.items").agg(F.sum("x.counts").alias("cnt")).where(F.col("cnt") >= least).orderBy("items").limit(MOST_CANDIDATES + 1).toArrow()
    if singles.num_rows > MOST_CANDIDATES:
        return None
    items, counts = singles["items"].to_numpy(), singles["cnt"].to_numpy()
    level, found = np.arange(len(items))[:, None], []
    while len(level):
        found.append((level, counts))
        candidates = _candidates(level)
        if candidates is None:
            return None
        if not len(candidates):
            break
        met = columns.mapInArrow(_count(items, candidates), "id long, cnt long").groupBy("id").agg(F.sum("cnt").alias("cnt")).where(F.col("cnt") >= least).orderBy("id").toArrow()
        level, counts = candidates[met["id"].to_numpy()], met["cnt"].to_numpy()
    sets = [r for own, _ in found for r in items[own].tolist()]
    cnt = np.concatenate([c for _, c in found]) if found else np.zeros(0, np.int64)
    out = spark.createDataFrame(pa.table({"items": pa.array(sets, pa.list_(pa.int64())), "support_cnt": pa.array(cnt, pa.int64())}))
    return staged(out) if len(sets) > LOCAL_ROWS else out
