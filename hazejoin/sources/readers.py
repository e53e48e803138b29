"""Readers and writers of collections."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import ustring as us
from ..operators.collections import as_collection

TABLES = "region nation customer supplier part orders lineitem events documents embeddings pages benchmark labels conversations".split()


def load_tables(spark: SparkSession, sf_dir: str, names: list[str] | None = None) -> dict[str, DataFrame]:
    return {t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in names or TABLES}


def read_notation(spark: SparkSession, path: str, strict: bool = True) -> DataFrame:
    """A collection from a text file of id<TAB>string lines in brace notation."""
    rows = spark.read.text(path).select(F.split("value", "\t", 2).alias("f")).where(F.size("f") == 2)
    return as_collection(rows.select(F.col("f")[0].cast("long").alias("sid"), us.parse_ustring(F.col("f")[1]).alias("pos")), strict)


def write_notation(strings: DataFrame, path: str) -> None:
    strings.select(F.concat_ws("\t", F.col("sid").cast("string"), us.format_ustring(F.col("pos")))).write.mode("overwrite").text(path)


def read_any(spark: SparkSession, path: str, form: str, schema: str | None = None) -> DataFrame:
    """parquet, orc, json or csv (with a header); csv and json take a schema rather than a guess."""
    if form not in ("parquet", "orc", "json", "csv"):
        raise ValueError("form must be parquet, orc, json or csv")
    reader = spark.read.schema(schema) if schema else spark.read
    return reader.option("header", True).format(form).load(path) if form == "csv" else reader.format(form).load(path)


def write_any(df: DataFrame, path: str, form: str, by: list[str] | None = None) -> None:
    writer = df.write.mode("overwrite").format(form)
    writer = writer.option("header", True) if form == "csv" else writer
    (writer.partitionBy(*by) if by else writer).save(path)
