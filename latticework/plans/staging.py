"""Cutting the lineage of iterative plans, and checks of what is broadcast."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: Rows of a side that may be broadcast; masks and counts are some 40 bytes a row.
BROADCAST_ROWS = 200_000


def staged(df: DataFrame) -> DataFrame:
    """Write ``df`` once to the session's shared checkpoint folder and read it from there."""
    sc = df.sparkSession.sparkContext
    if sc._jsc.sc().getCheckpointDir().isEmpty():
        folder = sc.getConf().get("spark.checkpoint.dir", None) or df.sparkSession.conf.get("spark.checkpoint.dir", None)
        if not folder and not sc.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints-"))
    return df.checkpoint(eager=True)


#: Rows of a frame that may be kept on the driver instead of the checkpoint folder, by a proven bound.
LOCAL_ROWS = 50_000


def counted(df: DataFrame, most: int) -> tuple[DataFrame, int]:
    """``staged`` with its row count, for a frame proven to have at most ``most`` rows: a few rows become a local relation.

    Loops over tiny levels then cost one job instead of a checkpoint and a count each;
    larger ones never reach the driver.
    """
    if most > LOCAL_ROWS:
        kept = staged(df)
        return kept, kept.count()
    rows = df.toArrow()
    return df.sparkSession.createDataFrame(rows), rows.num_rows


def held(df: DataFrame, most: int) -> DataFrame:
    return counted(df, most)[0]


def small(df: DataFrame, rows: int = BROADCAST_ROWS) -> bool:
    """Does a staged frame have at most ``rows`` rows? Counts no further than that."""
    return df.limit(rows + 1).count() <= rows


def broadcast_if_small(df: DataFrame, rows: int = BROADCAST_ROWS) -> DataFrame:
    """A broadcast hint where the checked size allows it."""
    return F.broadcast(df) if small(df, rows) else df
