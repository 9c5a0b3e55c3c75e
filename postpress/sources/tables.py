"""Explicit schemas of the given tables and readers."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession

#: The physical schemas.
SCHEMAS = {
    "documents": "doc_id BIGINT, text STRING, lang STRING, source STRING, n_chars BIGINT",
    "pages": "page_id BIGINT, url STRING, html STRING",
    "conversations": "conv_id BIGINT, turn BIGINT, role STRING, text STRING",
    "benchmark": "item_id BIGINT, text STRING",
    "labels": "doc_id BIGINT, quality INT, toxic INT",
    "lineitem": "l_orderkey BIGINT, l_partkey BIGINT, l_suppkey BIGINT, l_linenumber INT, l_quantity DOUBLE, l_extendedprice DOUBLE, l_discount DOUBLE, l_tax DOUBLE, l_returnflag STRING, l_linestatus STRING, l_shipdate TIMESTAMP_NTZ",
    "orders": "o_orderkey BIGINT, o_custkey BIGINT, o_orderstatus STRING, o_totalprice DOUBLE, o_orderdate TIMESTAMP_NTZ, o_orderpriority STRING",
    "events": "event_id BIGINT, ts TIMESTAMP_NTZ, user_id BIGINT, event_type STRING, value DOUBLE, props STRING",
    "embeddings": "vec_id BIGINT, embedding ARRAY<FLOAT>, label INT",
    "part": "p_partkey BIGINT, p_name STRING, p_brand STRING, p_type STRING, p_size INT, p_retailprice DOUBLE",
    "customer": "c_custkey BIGINT, c_name STRING, c_nationkey INT, c_acctbal DOUBLE, c_mktsegment STRING",
    "supplier": "s_suppkey BIGINT, s_name STRING, s_nationkey INT, s_acctbal DOUBLE",
    "nation": "n_nationkey INT, n_name STRING, n_regionkey INT",
    "region": "r_regionkey INT, r_name STRING",
}


def read_table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The table by its fixed schema; nothing is inferred."""
    return spark.read.schema(SCHEMAS[name]).parquet(f"{sf_dir}/{name}.parquet")


def read_documents(spark: SparkSession, path: str, kind: str, key: str = "key", text: str = "text") -> DataFrame:
    """Documents (key, text) from other formats: json, csv (with header) or text files (one document a line)."""
    if kind == "text":
        return spark.read.text(path).selectExpr("CAST(NULL AS STRING) AS key", "value AS text")
    reader = spark.read.schema(f"`{key}` STRING, `{text}` STRING")
    found = reader.option("header", True).option("multiLine", True).option("escape", '"').csv(path) if kind == "csv" else reader.json(path)
    return found.select(found[key].alias("key"), found[text].alias("text"))
