"""SQL names for attribute-set functions, table functions and context views."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql.functions import udtf

from latticework.operators.context import Context


@udtf(returnType="subset: bigint")
class Subsets:
    """All subsets of a mask with k attributes."""

    def eval(self, mask: int, k: int):
        from itertools import combinations

        own = [1 << p for p in range(mask.bit_length()) if mask >> p & 1]
        for part in combinations(own, k):
            yield (sum(part),)


@udtf(returnType="subset: bigint")
class LowerCovers:
    """All subsets with one attribute less."""

    def eval(self, mask: int):
        for p in range(mask.bit_length()):
            if mask >> p & 1:
                yield (mask ^ (1 << p),)


def register(spark: SparkSession) -> None:
    """``subsets(mask, k)`` and ``lower_covers(mask)`` as table functions; ``lectic_less`` and ``set_contains`` as SQL functions."""
    spark.udtf.register("subsets", Subsets)
    spark.udtf.register("lower_covers", LowerCovers)
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION lectic_less(a BIGINT, b BIGINT) RETURNS BOOLEAN RETURN a < b")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION set_contains(a BIGINT, b BIGINT) RETURNS BOOLEAN RETURN (a & b) = b")


def register_context(ctx: Context, name: str) -> None:
    """Views ``ctx_<name>`` (mask, weight) and ``attrs_<name>``, and the function ``closure_of_<name>``."""
    ctx.patterns.createOrReplaceTempView(f"ctx_{name}")
    ctx.attributes.createOrReplaceTempView(f"attrs_{name}")
    ctx.spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION closure_of_{name}(x BIGINT) RETURNS BIGINT RETURN (SELECT coalesce(bit_and(mask), {ctx.full}) FROM ctx_{name} WHERE (mask & x) = x)")
