"""Helpers shared by the corpus operators: staging, sizing and byte-level word hashing."""

from __future__ import annotations

import ctypes
import tempfile
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

MASK64 = (1 << 64) - 1


def staged(df: DataFrame) -> DataFrame:
    """Cut the lineage: write ``df`` once to the shared checkpoint folder and read it from there."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        sc.setCheckpointDir(shared_folder(df.sparkSession))
    return df.checkpoint(eager=True)


def shared_folder(spark: SparkSession) -> str:
    """The session's ``spark.checkpoint.dir``; only a local master without one (tests) gets a temporary folder."""
    sc = spark.sparkContext
    folder = sc.getConf().get("spark.checkpoint.dir", None) or spark.conf.get("spark.checkpoint.dir", None)
    if not folder and not sc.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    return folder or tempfile.mkdtemp(prefix="checkpoints-")


def fresh(df: DataFrame, *names: str) -> list[str]:
    """``names``, each with underscores added until no column of ``df`` is called so in any case."""
    taken = {c.lower() for c in df.columns}
    out = []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out


def text_bytes(df: DataFrame, text: str = "text") -> int:
    """The bytes of all texts: one scan of one column, no exchange."""
    return int(df.agg(F.coalesce(F.sum(F.octet_length(F.col(text)).cast("long")), F.lit(0))).first()[0])


def plan_bytes(df: DataFrame, text: str = "text") -> int:
    """Catalyst's size estimate of ``df`` in bytes (file sizes for a scan; no job runs).

    A frame that Catalyst knows nothing of (one made from rows) has its texts summed.
    """
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if known < 1 << 56:
        return known
    return text_bytes(df, text)


def power_of_two(n: float, low: int, high: int) -> int:
    """Smallest power of two that is at least ``n``, held within [low, high]."""
    p = low
    while p < n and p < high:
        p *= 2
    return p


def load(spark: SparkSession, sf_dir: str, table: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{table}.parquet")


def mix(h: np.ndarray) -> np.ndarray:
    """A bijective 64-bit finaliser (xor-shift-multiply)."""
    h = h.copy()
    h ^= h >> np.uint64(30)
    h *= np.uint64(0xBF58476D1CE4E5B9)
    h ^= h >> np.uint64(27)
    h *= np.uint64(0x94D049BB133111EB)
    h ^= h >> np.uint64(31)
    return h


class Rolling:
    """Polynomial hashes modulo 2**64 of any slice of a sequence, from one prefix sum.

    ``slice hash = (prefix[end] - prefix[start]) * base**-start``: powers of an odd
    base are invertible, so equal slices hash alike wherever they stand.
    """

    def __init__(self, base: int):
        self.base, self.inverse = base, pow(base, -1, 1 << 64)
        self.up = self.down = np.zeros(0, np.uint64)

    def _powers(self, n: int) -> None:
        if len(self.up) < n:
            n = max(n, 1 << 16)
            self.up = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, self.base, np.uint64)], dtype=np.uint64)
            self.down = np.cumprod(np.r_[np.uint64(1), np.full(n - 1, self.inverse, np.uint64)], dtype=np.uint64)

    def slices(self, values: np.ndarray, starts: np.ndarray, ends: np.ndarray) -> np.ndarray:
        self._powers(len(values) + 1)
        prefix = np.zeros(len(values) + 1, np.uint64)
        np.cumsum(values * self.up[: len(values)], out=prefix[1:])
        return (prefix[ends] - prefix[starts]) * self.down[starts]


_rng = np.random.Generator(np.random.PCG64(20))
BYTE_VALUES = _rng.integers(1, 1 << 63, 256, dtype=np.uint64) * np.uint64(2) + np.uint64(1)
#: Bytes that end a word: space and 0x09 to 0x0D.
BREAKS = np.isin(np.arange(256), [32, 9, 10, 11, 12, 13])
_bytes, _words = Rolling(0x9E3779B97F4A7C15), Rolling(0xD1342543DE82EF95)
BLOCK = 1 << 18


def _block_words(joined: bytes) -> tuple[np.ndarray, np.ndarray]:
    raw = np.frombuffer(joined, np.uint8)
    edge = np.flatnonzero(np.diff(np.r_[True, BREAKS[raw], True].astype(np.int8)))
    starts, ends = edge[0::2], edge[1::2]
    return mix(_bytes.slices(BYTE_VALUES[raw], starts, ends)), starts


def word_hashes(texts: list[bytes]) -> tuple[np.ndarray, np.ndarray]:
    """64-bit hashes of all words of all texts, and the number of words of each text.

    Works through blocks of a quarter of a megabyte (a longer text is a block of its
    own), so the byte-level arrays stay small.
    """
    hashes, counts, block, size = [], [], [], 0

    def flush() -> None:
        nonlocal block, size
        if block:
            h, at = _block_words(b"\n".join(block))
            stops = np.cumsum([len(t) + 1 for t in block])
            hashes.append(h)
            counts.append(np.diff(np.searchsorted(at, np.r_[0, stops])))
            block, size = [], 0

    for t in texts:
        block.append(t)
        size += len(t)
        if size >= BLOCK:
            flush()
    flush()
    if not hashes:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate(hashes), np.concatenate(counts)


def window_hashes(words: np.ndarray, counts: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """Rolling hashes of all windows of ``width`` words within one text, and where they start."""
    n = len(words) - width + 1
    if n <= 0:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    ends = np.cumsum(counts)
    last_start = np.repeat(ends - width, counts)  # of each word's own text
    starts = np.flatnonzero(np.arange(len(words)) <= last_start)
    return mix(_words.slices(words, starts, starts + width)), starts


def lean(kernel: Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]) -> Callable[[Iterator[pa.RecordBatch]], Iterator[pa.RecordBatch]]:
    """``kernel``, giving freed memory back to the system as its task ends.

    Workers wait for further tasks, and the allocators would keep what the largest blocks took.
    """

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        yield from kernel(batches)
        pa.default_memory_pool().release_unused()
        trim = getattr(ctypes.CDLL(None), "malloc_trim", None)  # the GNU library's; others return memory by themselves
        if trim:
            trim(0)

    return run


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def slices(batch: pa.RecordBatch, text: str, most: int) -> Iterator[pa.RecordBatch]:
    """Consecutive slices with some ``most`` bytes in column ``text`` (a longer value is a slice of its own)."""
    sizes = pc.fill_null(pc.binary_length(batch.column(text)), 0).to_numpy(zero_copy_only=False).astype(np.int64)
    part = (np.cumsum(sizes) - sizes) // most
    edges = np.flatnonzero(np.r_[True, part[1:] != part[:-1], True]) if len(part) else []
    for a, b in zip(edges[:-1], edges[1:], strict=True):
        yield batch.slice(int(a), int(b - a))
