"""The given tables, read with checked schemas."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: Columns every table must have, with the types that reads may show.
COLUMNS = {
    "region": {"r_regionkey": ("int", "bigint"), "r_name": ("string",)},
    "nation": {"n_nationkey": ("int", "bigint"), "n_name": ("string",), "n_regionkey": ("int", "bigint")},
    "customer": {"c_custkey": ("bigint",), "c_nationkey": ("int", "bigint")},
    "supplier": {"s_suppkey": ("bigint",), "s_nationkey": ("int", "bigint")},
    "part": {"p_partkey": ("bigint",), "p_brand": ("string",), "p_type": ("string",)},
    "orders": {"o_orderkey": ("bigint",), "o_custkey": ("bigint",), "o_orderstatus": ("string",), "o_orderdate": ("timestamp", "timestamp_ntz"), "o_orderpriority": ("string",)},
    "lineitem": {"l_orderkey": ("bigint",), "l_partkey": ("bigint",), "l_suppkey": ("bigint",), "l_linenumber": ("int", "bigint"), "l_returnflag": ("string",), "l_shipdate": ("timestamp", "timestamp_ntz")},
    "events": {"event_id": ("bigint",), "ts": ("timestamp", "timestamp_ntz"), "user_id": ("bigint",), "event_type": ("string",), "value": ("double",), "props": ("string",)},
    "documents": {"doc_id": ("bigint",), "text": ("string",), "lang": ("string",), "source": ("string",)},
    "embeddings": {"vec_id": ("bigint",)},
    "pages": {"page_id": ("bigint",), "url": ("string",), "html": ("string",)},
    "benchmark": {"item_id": ("bigint",), "text": ("string",)},
    "labels": {"doc_id": ("bigint",), "quality": ("int", "bigint")},
    "conversations": {"conv_id": ("bigint",), "turn": ("bigint", "int"), "role": ("string",), "text": ("string",)},
}


def read(spark: SparkSession, folder: str, name: str) -> DataFrame:
    """One table; raises ValueError when a needed column is missing or has another type."""
    df = spark.read.parquet(f"{folder}/{name}.parquet")
    types = dict(df.dtypes)
    for column, allowed in COLUMNS[name].items():
        if types.get(column) not in allowed:
            raise ValueError(f"{name}.{column} is {types.get(column)}, not {' or '.join(allowed)}")
    return df


def tables(spark: SparkSession, folder: str) -> dict[str, DataFrame]:
    return {name: read(spark, folder, name) for name in COLUMNS}
