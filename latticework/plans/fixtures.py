"""Small inline contexts: worked examples and exercises."""

from __future__ import annotations

from pyspark.sql import SparkSession

from latticework.operators.context import Context

# Objects of each example as item strings or lists, in attribute order.
EXAMPLES: dict[str, tuple[list[str], list]] = {
    "toy": (list("abce"), ["ac", "be", "bce"]),
    "ten": (list("epcli"), ["ec", "ec", "eci", "eci", "eli", "eli", "pli", "pli", "pli", "pl"]),
    "planets": (list("smlnfyx"), ["sny", "lfy", "sny", "snx", "mfy", "sfy", "lfy", "mfy", "snx"]),
    "sign": (["round", "polygonal", "rectangular"], [["round"], ["polygonal", "rectangular"], ["polygonal"]]),
    "nominal3": (list("abc"), ["a", "b", "c"]),
    "sex": (list("fm"), ["f", "m"]),
    "colours": (["red", "yellow", "blue"], [["red", "yellow"], ["blue", "yellow"], ["blue", "red"]]),
    "phones": (["cordless", "answering", "memory", "display"], [["cordless", "display"], ["answering", "memory"], ["cordless", "answering", "display"], ["memory"]]),
}


def example(spark: SparkSession, name: str) -> Context:
    attrs, rows = EXAMPLES[name]
    df = spark.createDataFrame([(i, list(r)) for i, r in enumerate(rows)], "obj long, items array<string>")
    return Context.from_transactions(df, "obj", "items", attrs)
