"""Given tables with their schemas asserted, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

#: The columns that are relied on.
COLUMNS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double,"
    " l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp",
    "events": "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
    "benchmark": "item_id bigint, text string",
}


def _kind(simple: str) -> str:
    return simple.replace("timestamp_ntz", "timestamp")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; a column that is missing or of another type is an error, further columns are not."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    found = {c: _kind(t) for c, t in df.dtypes}
    for field in COLUMNS[name].split(","):
        column, kind = field.split()
        if found.get(column) not in (kind, {"int": "bigint", "bigint": "int"}.get(kind)):
            raise TypeError(f"{name}.{column} is {found.get(column)}, not {kind}")
    return df


def edge_list(spark: SparkSession, path: str, *, sep: str = ",") -> DataFrame:
    """Edges from text files of two integers a line, weight 1."""
    return spark.read.schema("src long, dst long").csv(path, sep=sep).withColumn("w", F.lit(1.0))


def write_cells(edges: DataFrame, path: str) -> None:
    """Edges in folders by panel, so that a task reads its panel alone."""
    edges.write.mode("overwrite").partitionBy("panel").parquet(path)


def write_bucketed(edges: DataFrame, name: str, buckets: int, *keys: str) -> None:
    """A table bucketed by key: later joins on it need no exchange."""
    edges.write.mode("overwrite").bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(name)


def write_weights(spark: SparkSession, weights: list, path: str) -> None:
    """(layer, i, j, w) of a net."""
    rows = [(layer + 1, i, j, float(x)) for layer, w in enumerate(weights) for i, row in enumerate(w) for j, x in enumerate(row)]
    spark.createDataFrame(rows, "layer int, i int, j int, w double").coalesce(1).write.mode("overwrite").parquet(path)


def read_weights(spark: SparkSession, path: str) -> list:
    import numpy as np

    rows = spark.read.parquet(path).toPandas()
    out = []
    for _, part in rows.sort_values(["layer", "i", "j"]).groupby("layer"):
        out.append(np.array(part["w"]).reshape(part["i"].max() + 1, part["j"].max() + 1))
    return out
