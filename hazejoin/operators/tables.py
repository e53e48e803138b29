"""Durable intermediate tables and distributed numbering."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def shared_dir(spark: SparkSession) -> str:
    """The cluster's checkpoint folder, which driver and executors share; one is set only where there is none and all runs on one machine."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
        if not option.isDefined():
            if not spark.sparkContext.master.startswith("local"):
                raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            spark.sparkContext.setCheckpointDir(f"file:///tmp/checkpoints/{uuid.uuid4().hex}")
            option = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = option.get()
    return found.rstrip("/")


def materialize(df: DataFrame) -> DataFrame:
    """``df`` written to the shared folder and read again: computed once, its lineage cut."""
    path = f"{shared_dir(df.sparkSession)}/u-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def number_rows(df: DataFrame, by: str, out: str) -> DataFrame:
    """Number the rows 1, 2, ... by a column without repeats.

    Ranges of the column are numbered apart and shifted by the counts of the ranges before, so no task holds all rows.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    ranged = materialize(df.repartitionByRange(n, by).withColumn("_pid", F.spark_partition_id()))
    counts = ranged.groupBy("_pid").agg(F.count("*").alias("_n"))
    before = counts.select("_pid", F.coalesce(F.sum("_n").over(Window.orderBy("_pid").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).alias("_base"))
    own = F.row_number().over(Window.partitionBy("_pid").orderBy(by))
    return ranged.join(F.broadcast(before), "_pid").withColumn(out, (F.col("_base") + own).cast("long")).drop("_pid", "_base")
