"""Sources and sinks: Parquet tables with declared schemas, edge files in several formats."""

from __future__ import annotations

import tempfile

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from fairseed.shipping import ship

#: Columns of the given tables, as written in their files.
SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey bigint, o_custkey bigint, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey bigint, l_partkey bigint, l_suppkey bigint, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id bigint, ts timestamp_ntz, user_id bigint, event_type string, value double, props string",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "embeddings": "vec_id bigint, embedding array<float>, label int",
    "pages": "page_id bigint, url string, html string",
    "benchmark": "item_id bigint, text string",
    "labels": "doc_id bigint, quality int, toxic int",
    "conversations": "conv_id bigint, turn int, role string, text string",
}

EDGES = "src bigint, dst bigint, p_num bigint, p_den bigint, pos int"
MEMBERS = "lens_id int, comm_id bigint, node_id bigint, slot bigint"
COMMS = "lens_id int, comm_id bigint, n bigint, alpha_ppm int"


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table. Types come from the file footer where they differ from the declared ones."""
    ship(spark)
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def work_dir(spark: SparkSession) -> str:
    """The shared folder of the cluster, or a folder of this machine where none is set."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="fairseed-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Cut the lineage by a reliable checkpoint in the shared folder."""
    work_dir(df.sparkSession)
    return df.checkpoint(eager=True)


def write_edges(edges: DataFrame, path: str, kind: str) -> None:
    """Edge list as csv, json or tab-separated text with a comment line."""
    if kind == "text":
        line = F.concat_ws("\t", "src", "dst")
        edges.select(line.alias("value")).unionByName(edges.sparkSession.createDataFrame([("# src\tdst",)], "value string")).write.mode("overwrite").text(path)
    else:
        getattr(edges.write.mode("overwrite"), kind)(path)


def read_edges(spark: SparkSession, path: str, kind: str) -> DataFrame:
    if kind == "text":
        parts = F.split(F.col("value"), r"\s+")
        rows = spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != ""))
        return rows.select(parts[0].cast("bigint").alias("src"), parts[1].cast("bigint").alias("dst"))
    return getattr(spark.read.schema("src bigint, dst bigint"), kind)(path)


def write_store(df: DataFrame, path: str, *by: str) -> None:
    """Append to a partitioned Parquet store, such as one of samples by stream and bucket."""
    df.write.mode("append").partitionBy(*by).parquet(path)
