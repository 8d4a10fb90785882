"""Orders of the sparse (S) and dense (D) products over a pass forward and back: 4**L for L layers, written F1..FL BL..B1."""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F


def enumerate_orders(layers: int) -> list[str]:
    return ["".join(p) for p in product("SD", repeat=2 * layers)]


def order_id(order: str) -> int:
    """Number of a two-layer order: two, one for the forward layers, eight, four for the backward ones if dense first."""
    f1, f2, b2, b1 = (c == "D" for c in order)
    return 2 * f1 + f2 + 8 * b2 + 4 * b1


def order_of(number: int) -> str:
    return "".join("D" if number & bit else "S" for bit in (2, 1, 8, 4))


def as_df(spark: SparkSession, layers: int) -> DataFrame:
    """(number, ord): bit k of the number is the k-th letter from the right."""
    letter = lambda k: F.when(F.col("id").bitwiseAND(1 << k) > 0, "D").otherwise("S")
    text = F.concat(*[letter(k) for k in reversed(range(2 * layers))])
    return spark.range(4**layers).select(F.col("id").cast("int").alias("number"), text.alias("ord"))


def dominated(a: str, b: str) -> Column:
    """Whether the row named ``a`` is dominated by that named ``b``: no better in both measures, worse in one."""
    return (
        (F.col(f"{b}.comm") <= F.col(f"{a}.comm"))
        & (F.col(f"{b}.sparse") <= F.col(f"{a}.sparse"))
        & ((F.col(f"{b}.comm") < F.col(f"{a}.comm")) | (F.col(f"{b}.sparse") < F.col(f"{a}.sparse")))
    )


def pareto(costs: DataFrame, *keys: str) -> DataFrame:
    """Rows that no other row of the same keys dominates; ties stay."""
    same = F.lit(True)
    for k in keys:
        same = same & F.col(f"a.{k}").eqNullSafe(F.col(f"b.{k}"))
    return costs.alias("a").join(costs.alias("b"), same & dominated("a", "b"), "left_anti")


def pareto_of(costs: list[tuple]) -> list[tuple]:
    """The same over (name, comm, sparse) tuples."""
    worse = lambda a, b: b[1] <= a[1] and b[2] <= a[2] and (b[1] < a[1] or b[2] < a[2])
    return [a for a in costs if not any(worse(a, b) for b in costs)]
