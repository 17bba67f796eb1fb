"""Dense vertex ids: the rank of a key in byte order, found without a global window."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..plans.staging import staged


def dense(keys: DataFrame, key: str = "key") -> DataFrame:
    """(v, key): v runs from 0 in the order of the distinct non-null keys.

    Keys are range-partitioned; each part numbers its own and starts after those before it.
    Only one count per part is summed up beforehand.
    """
    distinct = keys.select(key).where(F.col(key).isNotNull()).distinct()
    parted = staged(distinct.repartitionByRange(key).withColumn("part", F.spark_partition_id()), "ids")
    sizes = parted.groupBy("part").count()
    before = sizes.select("part", (F.sum("count").over(Window.orderBy("part")) - F.col("count")).alias("before"))
    place = F.row_number().over(Window.partitionBy("part").orderBy(key)) - 1
    return parted.withColumn("place", place).join(F.broadcast(before), "part").select((F.col("before") + F.col("place")).cast("bigint").alias("v"), key)
