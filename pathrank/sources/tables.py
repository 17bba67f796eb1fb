"""The given tables with declared schemas, edge lists in other formats, and graph artefacts."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

SCHEMAS = {
    "region": "r_regionkey int, r_name string",
    "nation": "n_nationkey int, n_name string, n_regionkey int",
    "supplier": "s_suppkey bigint, s_name string, s_nationkey int, s_acctbal double",
    "customer": "c_custkey bigint, c_name string, c_nationkey int, c_acctbal double, c_mktsegment string",
    "part": "p_partkey bigint, p_name string, p_brand string, p_type string, p_size int, p_retailprice double",
    "documents": "doc_id bigint, text string, lang string, source string, n_chars bigint",
    "labels": "doc_id bigint, quality int, toxic int",
    "benchmark": "item_id bigint, text string",
    "pages": "page_id bigint, url string, html string",
    "conversations": "conv_id bigint, turn bigint, role string, text string",
}
EDGES = "src bigint, dst bigint"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A given table; those with timestamps keep the schema in their files."""
    reader = spark.read.schema(SCHEMAS[name]) if name in SCHEMAS else spark.read
    return reader.parquet(f"{sf_dir}/{name}.parquet")


def edges(spark: SparkSession, path: str, format: str = "parquet", sep: str = ",") -> DataFrame:
    """An edge list (src, dst) from Parquet, ORC, JSON lines, CSV or blank-separated text ('#' starts a comment)."""
    if format in ("parquet", "orc", "json"):
        return spark.read.schema(EDGES).format(format).load(path)
    if format == "csv":
        return spark.read.schema(EDGES).option("sep", sep).option("comment", "#").csv(path)
    if format == "text":
        cells = F.split(F.trim("value"), "\\s+")
        rows = spark.read.text(path).where(~F.col("value").startswith("#") & (F.trim("value") != ""))
        return rows.select(F.get(cells, F.lit(0)).try_cast("bigint").alias("src"), F.get(cells, F.lit(1)).try_cast("bigint").alias("dst"))
    raise ValueError(f"unknown format {format}")


def save_slots(slots: DataFrame, name: str, buckets: int) -> None:
    """Slots as a table bucketed and sorted by vertex and shard: joins on both need no exchange of them."""
    slots.write.mode("overwrite").bucketBy(buckets, "v", "shard").sortBy("v", "shard").saveAsTable(name)
