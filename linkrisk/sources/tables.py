"""The given tables with asserted schemas, edge lists in other formats, and sinks."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "customer": "c_custkey long, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "supplier": "s_suppkey long, s_name string, s_nationkey int, s_acctbal double",
    "part": "p_partkey long, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "orders": "o_orderkey long, o_custkey long, o_orderstatus string, o_totalprice double, o_orderdate timestamp_ntz, o_orderpriority string",
    "lineitem": "l_orderkey long, l_partkey long, l_suppkey long, l_linenumber int, l_quantity double, l_extendedprice double, l_discount double, l_tax double, l_returnflag string, l_linestatus string, l_shipdate timestamp_ntz",
    "events": "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string",
    "pages": "page_id long, url string, html string",
    "documents": "doc_id long, text string, lang string, source string, n_chars long",
    "embeddings": "vec_id long, embedding array<float>, label int",
    "labels": "doc_id long, quality int, toxic int",
    "conversations": "conv_id long, turn long, role string, text string",
    "benchmark": "item_id long, text string",
}


def scan(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; columns that the asserted schema lacks, or of another kind, raise."""
    df = spark.read.parquet(f"{sf_dir}/{name}.parquet")
    have = {f.name: f.dataType.simpleString() for f in df.schema}
    for column, kind in (c.split() for c in SCHEMAS[name].split(", ")):
        found = have.get(column)
        if found is None or not _agrees(found, kind):
            raise ValueError(f"{name}.{column} is {found}, not {kind}")
    return df


def _agrees(found: str, kind: str) -> bool:
    same = {"long": ("bigint", "int"), "timestamp_ntz": ("timestamp_ntz", "timestamp"), "int": ("int", "bigint"), "array<float>": ("array<float>", "array<double>")}
    return found in same.get(kind, (kind,))


def read_edges(spark: SparkSession, path: str, fmt: str = "parquet", snap: int = 0) -> DataFrame:
    """EDGE(snap, src, dst) from parquet, csv, json or orc with columns src and dst, or from text lines `src dst`."""
    if fmt == "text":
        parts = F.split(F.trim("value"), r"\s+")
        df = spark.read.text(path).where(F.size(parts) >= 2).select(parts[0].alias("src"), parts[1].alias("dst"))
    elif fmt in ("csv", "json"):
        df = spark.read.format(fmt).schema("src string, dst string").option("header", "true").load(path)
    else:
        df = spark.read.format(fmt).load(path)
    have = df if "snap" in df.columns else df.withColumn("snap", F.lit(snap))
    return have.select(F.col("snap").cast("int").alias("snap"), F.col("src").cast("string").alias("src"), F.col("dst").cast("string").alias("dst"))


def write_by_snapshot(df: DataFrame, path: str, mode: str = "overwrite") -> None:
    """One folder a snapshot, so that a snapshot's filter prunes the scan."""
    df.write.mode(mode).partitionBy("snap").parquet(path)


def write_bucketed(df: DataFrame, name: str, key: str, buckets: int) -> None:
    """A table whose rows of one key share a bucket: joins and sums by that key need no shuffle later."""
    df.write.mode("overwrite").bucketBy(buckets, key).sortBy(key).saveAsTable(name)


def append_models(models: DataFrame, path: str) -> None:
    """The log of fitted models; a run adds rows and never rewrites any."""
    models.write.mode("append").parquet(path)
