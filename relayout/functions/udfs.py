"""User-defined functions, each with a use that built-in functions lack or as the Arrow twin of an expression; SQL registration of all."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ..session import ship

# Types as objects: text would need a session when this module is imported.
VECTOR = T.ArrayType(T.DoubleType())
WHOLE, TEXT = T.IntegerType(), T.StringType()
GRAM = T.StructType([T.StructField("position", WHOLE), T.StructField("gram", TEXT)])
STEP = T.StructType([T.StructField(n, t) for n, t in (("step", WHOLE), ("kind", TEXT), ("phase", TEXT), ("layer", WHOLE), ("width", WHOLE), ("layout", TEXT))])


@F.pandas_udf(VECTOR)
def softmax(rows: pd.Series) -> pd.Series:
    """Stable softmax of each array."""

    def one(x):
        e = np.exp(np.asarray(x, dtype=float) - np.max(x))
        return e / e.sum()

    return rows.map(one)


@F.pandas_udf(VECTOR)
def vec_sum(rows: pd.Series) -> list[float]:
    """Sum of arrays of equal length in a group."""
    return np.sum(np.stack(rows.to_numpy()), axis=0).tolist() if len(rows) else []


@F.udtf(returnType=GRAM)
class Ngrams:
    """The n-grams of a text's letters with their places."""

    def eval(self, text: str, n: int) -> Iterator[tuple[int, str]]:
        for i in range(len(text or "") - n + 1):
            yield i, text[i : i + n]


@F.udtf(returnType=STEP)
class OrderSteps:
    """The step list of an order for two layers of given widths."""

    def eval(self, order: str, f0: int, f1: int, f2: int) -> Iterator[tuple]:
        from relayout.plans.steps import build

        for k, s in enumerate(build(order, (f0, f1, f2))):
            yield k, s.kind, s.phase, s.layer, s.width, s.layout


def register(spark: SparkSession) -> None:
    ship(spark)
    spark.udf.register("softmax", softmax)
    spark.udf.register("vec_sum", vec_sum)
    spark.udtf.register("ngrams", Ngrams)
    spark.udtf.register("order_steps", OrderSteps)
