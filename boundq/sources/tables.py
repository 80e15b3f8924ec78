"""Readers for the given tables, row identities and derived strata."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import key_text

#: Identity columns of each table; lineitem has no shorter key.
IDENTITY = {
    "lineitem": ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"],
    "orders": ["o_orderkey"],
    "events": ["event_id"],
    "customer": ["c_custkey"],
    "part": ["p_partkey"],
    "supplier": ["s_suppkey"],
    "nation": ["n_nationkey"],
    "region": ["r_regionkey"],
    "documents": ["doc_id"],
    "pages": ["page_id"],
    "labels": ["doc_id"],
    "benchmark": ["item_id"],
    "conversations": ["conv_id", "turn"],
    "embeddings": ["vec_id"],
}


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_csv(spark: SparkSession, path: str, schema: str, header: bool = True) -> DataFrame:
    """CSV with a given schema: nothing is inferred, so nothing is read twice."""
    return spark.read.schema(schema).csv(path, header=header)


def read_json(spark: SparkSession, path: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).json(path)


def literal_frame(spark: SparkSession, rows: list[tuple], schema: str) -> DataFrame:
    return spark.createDataFrame(rows, schema)


def row_id(name: str) -> Column:
    """Row identity as text."""
    parts: list[str | Column] = list(IDENTITY[name])
    if name == "lineitem":
        parts.append(F.round(F.col("l_extendedprice") * 100).cast("long"))
    return key_text(*parts)


def row_id_sql(name: str) -> str:
    parts = [f"{c}::VARCHAR" for c in IDENTITY[name]]
    if name == "lineitem":
        parts.append("round(l_extendedprice * 100)::BIGINT::VARCHAR")
    return " || '|' || ".join(parts)


def with_strata(df: DataFrame, name: str) -> DataFrame:
    """Derived columns that stratified samples of the given tables use."""
    if name == "lineitem":
        return df.withColumn("shipyear", F.year("l_shipdate")).withColumn("shipmonth", F.date_format("l_shipdate", "yyyy-MM"))
    if name == "events":
        return df.withColumn("day", F.date_format("ts", "yyyy-MM-dd")).withColumn("vband", F.floor(F.col("value") / 25).cast("long"))
    return df


def with_strata_sql(name: str) -> str:
    """The same as a DuckDB subquery."""
    if name == "lineitem":
        return "(SELECT *, year(l_shipdate) AS shipyear, strftime(l_shipdate, '%Y-%m') AS shipmonth FROM lineitem)"
    if name == "events":
        return "(SELECT *, strftime(ts, '%Y-%m-%d') AS day, floor(value / 25)::BIGINT AS vband FROM events)"
    return name
