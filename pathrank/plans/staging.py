"""Results written to the shared checkpoint folder, so that lineage ends and lost executors cost little."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession

LOCAL_DIR = "/tmp/checkpoints"


def shared_dir(spark: SparkSession) -> str:
    """The folder that all executors share: `spark.checkpoint.dir`. Only a session on one machine does without."""
    held = spark.sparkContext._jsc.sc().getCheckpointDir()
    if not held.isDefined():
        path = spark.conf.get("spark.checkpoint.dir", None)
        if not path and spark.sparkContext.master.split("[")[0] != "local":
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        spark.sparkContext.setCheckpointDir(path or LOCAL_DIR)
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
    return held.get()


def new_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def staged(df: DataFrame, name: str = "stage", path: str | None = None) -> DataFrame:
    """`df` as a Parquet table in the shared folder (at `path`, added to what lies there, if given), read back with its own schema."""
    path = path or new_path(df.sparkSession, name)
    df.write.mode("append").parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def bucketed(df: DataFrame, name: str, keys: tuple[str, ...], buckets: int) -> DataFrame:
    """`df` as a table in the shared folder, one file per bucket of its keys: joins on them leave it where it is."""
    spark = df.sparkSession
    path = new_path(spark, name)
    table = f"{name}_{path.rsplit('-', 1)[1]}"
    df.repartition(buckets, *keys).write.option("path", path).bucketBy(buckets, *keys).sortBy(*keys).saveAsTable(table)
    return spark.table(table)


def discard(spark: SparkSession, paths: list[str]) -> None:
    """Deletes staged results that no plan reads any more."""
    for path in paths:
        where = spark._jvm.org.apache.hadoop.fs.Path(path)
        where.getFileSystem(spark._jsc.hadoopConfiguration()).delete(where, True)
