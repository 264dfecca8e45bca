"""Sum-of-squares packing: keep the open rows spread evenly over their free capacities.

A piece goes to the open row for which the sum over all free capacities of the squared
number of open rows becomes smallest. No capacity then piles up, and later pieces find
rows that they fill. In the plain rule (``fresh``) a new row competes with the open ones;
by default one opens only where no open one holds the piece, and longer pieces come
first: on text lengths both together reach the lower bound, where the plain online rule
stays a quarter of a percent above it. Pieces are dealt by hash into groups
of bounded size; a group leaves a row or so partly filled, however large it is.

Defined cases: a null or empty text is one separator id; a null ``doc_id`` is packed
and stays null; repeated rows are packed as often as they occur; extra columns are
ignored; an empty table gives no rows.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from latticework.llm.common import staged
from latticework.llm.token_packing import ROW, token_pieces

GROUP_PIECES = 64_000
_FAR = 1 << 40


def sum_of_squares(lengths: np.ndarray, capacity: int, fresh: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Row number and offset of each piece, placed in the given order.

    With ``fresh`` a new row competes with the open ones, and an open one wins a tie; of
    open rows the one that gets full, then the fullest, wins it. Full rows count nowhere.
    """
    row, offset = np.zeros(len(lengths), np.int64), np.zeros(len(lengths), np.int64)
    open_rows: list[list[int]] = [[] for _ in range(capacity + 1)]
    count = np.zeros(capacity + 1, np.int64)  # of open rows by free capacity
    leave = np.full(capacity + 1, _FAR, np.int64)  # half the change when a row leaves that capacity
    n = 0
    for i, s in enumerate(lengths.tolist()):
        # Halved changes of the sum: +count+1/2 where a row arrives, -count+1/2 where one leaves.
        free = capacity
        best = -int(count[s]) + 0.5 if s < capacity and count[s] else _FAR / 2
        if count[s]:
            free = s
        if s < capacity:
            change = count[1 : capacity - s] + leave[s + 1 : capacity]
            if len(change):
                k = int(change.argmin())
                if change[k] + 1 < best:
                    free, best = k + s + 1, change[k] + 1
        if fresh and s < capacity and count[capacity - s] + 0.5 < best:
            free = capacity
        if free == capacity:
            r, n = n, n + 1
        else:
            r = open_rows[free].pop()
            count[free] -= 1
            leave[free] = -count[free] if count[free] else _FAR
        row[i], offset[i] = r, capacity - free
        if left := free - s:
            open_rows[left].append(r)
            count[left] += 1
            leave[left] = -count[left]
    return row, offset


def arrange(lengths: np.ndarray, tie: np.ndarray) -> np.ndarray:
    """The order in which pieces are placed: longest first, equal lengths by ``tie``."""
    return np.lexsort((tie, -lengths))


def _pack(capacity: int, plain: bool):
    def run(key: tuple, table: pa.Table) -> pa.Table:
        lengths, tie = table["length"].to_numpy(), table["ids_crc32"].to_numpy()
        order = np.lexsort((table["piece"].to_numpy(), tie)) if plain else arrange(lengths, tie)
        row, offset = np.zeros(len(order), np.int64), np.zeros(len(order), np.int64)
        row[order], offset[order] = sum_of_squares(lengths[order], capacity, plain)
        return table.drop_columns(["pack_group", "copy"]).append_column("sequence_id", pa.array((int(key[0].as_py()) << 32) | row)).append_column("offset", pa.array(offset))

    return run


def pack(docs: DataFrame, path: str | None = None, capacity: int = ROW, group_pieces: int = GROUP_PIECES, plain: bool = False) -> DataFrame:
    """(doc_id, piece, start, length, ids_crc32, sequence_id, offset) of every piece.

    ``plain``: the online rule, pieces in an order by hash and new rows in competition.
    """
    pieces = staged(token_pieces(docs, path, capacity))
    groups = max(1, round(pieces.count() / group_pieces))
    dealt = pieces.withColumn("pack_group", F.pmod(F.xxhash64("doc_id", "piece", "ids_crc32", "copy"), F.lit(groups)))
    return dealt.groupBy("pack_group").applyInArrow(_pack(capacity, plain), "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
