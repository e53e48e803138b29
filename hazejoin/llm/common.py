"""What several operators share: durable intermediate tables, ordered offsets and connected components."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from hazejoin import ship


def shared_dir(spark: SparkSession) -> str:
    """The folder for intermediate tables that the driver and all executors share.

    It is the cluster's ``spark.checkpoint.dir``; only where that is unset and all runs on one machine one is set here.
    """
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        option = spark.sparkContext._jsc.sc().getCheckpointDir()
        if option.isDefined():
            found = option.get()
        elif not spark.sparkContext.master.startswith("local"):
            raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        else:
            found = f"file:///tmp/checkpoints/{uuid.uuid4().hex}"
            spark.sparkContext.setCheckpointDir(found)
            found = spark.sparkContext._jsc.sc().getCheckpointDir().get()
    return found.rstrip("/")


def materialize(df: DataFrame, path: str | None = None) -> DataFrame:
    """Write ``df`` as a table in the shared folder and read it again.

    That cuts the lineage, computes ``df`` once for all its readers, and survives a lost executor.
    """
    spark = df.sparkSession
    path = path or f"{shared_dir(spark)}/t-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    return spark.read.schema(df.schema).parquet(path)


def remove(spark: SparkSession, folder: str) -> None:
    """Delete a folder of the shared file system."""
    path = spark._jvm.org.apache.hadoop.fs.Path(folder)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)


def discard(*tables: DataFrame) -> None:
    """Delete the files behind materialized tables that no later plan reads."""
    for df in tables:
        for folder in {f.rpartition("/")[0] for f in df.inputFiles()}:
            remove(df.sparkSession, folder)


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)`` with ``value`` evaluated once for the row, also where lambdas inside ``body`` use it."""
    return F.transform(F.array(value), body)[0]


def text_of(df: DataFrame) -> DataFrame:
    """doc_id and text alone (other columns can't clash), a null text as an empty one; a row without an id is a document like any other."""
    ship(df.sparkSession)
    return df.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text"), F.lit("")).alias("text"))


def row_hash(text: str = "text") -> Column:
    """Tells rows that repeat a doc_id apart: a hash of the whole text (null: as empty)."""
    return F.xxhash64(F.coalesce(F.col(text), F.lit("")))


def keep_rows(docs: DataFrame, kept: DataFrame) -> DataFrame:
    """The rows of ``docs`` whose doc_id (null or not) and row hash are in ``kept`` (doc_id, row)."""
    own = "_" * (1 + max(map(len, docs.columns)))  # no column of docs begins like that
    kept = kept.select(F.col("doc_id").alias(own + "id"), F.col("row").alias(own + "row"))
    same = docs["doc_id"].cast("long").eqNullSafe(kept[own + "id"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == kept[own + "row"])
    return docs.join(kept, same, "left_semi")


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def ordered(df: DataFrame, keys: list[str]) -> DataFrame:
    """``df`` with ``pid``, the number of its range of ``keys``; a higher range has a higher number.

    The rows are written once, so that every reader sees the same ranges. Keep ``df`` narrow.
    """
    spark = df.sparkSession
    ranged = df.repartitionByRange(partitions(spark), *[F.col(k) for k in keys])
    return materialize(ranged.withColumn("pid", F.spark_partition_id()))


def running(df: DataFrame, keys: list[str], weight: str, out: str, by: list[str] | None = None) -> DataFrame:
    """For rows of ``ordered``: the sum of ``weight`` over all rows before (by ``keys``, within ``by``) as ``out``.

    Sums per range are small (ranges times groups of ``by``, both bounded by parameters), so they are added up in one
    window and broadcast; within a range a window sums up. No task ever holds more than a range.
    """
    by = by or []
    sums = df.groupBy("pid", *by).agg(F.sum(weight).alias("_sum"))
    before = Window.partitionBy(*by).orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)
    base = sums.select("pid", *by, F.coalesce(F.sum("_sum").over(before), F.lit(0)).alias("_base"))
    inside = Window.partitionBy("pid", *by).orderBy(*keys).rowsBetween(Window.unboundedPreceding, -1)
    own = df.withColumn("_own", F.coalesce(F.sum(weight).over(inside), F.lit(0)))
    return (
        own.join(F.broadcast(base), ["pid", *by])
        .withColumn(out, (F.col("_base") + F.col("_own")).cast("long"))
        .drop("_base", "_own", "pid")
    )


def components(links: DataFrame, rounds: int = 60) -> DataFrame:
    """Connected components of ``links`` (long columns a, b): rows (node, root), root the smallest node reachable.

    Alternates the large-star and the small-star step until no link changes. Each step is a minimum per node, which
    combines on the map side, and a join back; each round is written to the shared folder. Roots themselves and nodes
    without links have no row. Self-links are allowed.
    """
    edges = materialize(
        links.select(F.greatest("a", "b").alias("u"), F.least("a", "b").alias("v")).where("u <> v").distinct()
    )

    def stamp(table: DataFrame) -> tuple:
        row = table.agg(F.count("*").alias("n"), F.sum(F.xxhash64("u", "v").cast("decimal(38,0)")).alias("h")).first()
        return row["n"], row["h"]

    last = stamp(edges)
    for _ in range(rounds):
        both = edges.union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
        least = both.groupBy("u").agg(F.min("v").alias("m")).withColumn("m", F.least("u", "m"))
        large = both.join(least, "u").where("v > u").select(F.col("v").alias("u"), F.col("m").alias("v"))
        large = large.where("u <> v").distinct()
        lower = large.groupBy("u").agg(F.min("v").alias("m"))
        small = large.join(lower, "u").select(F.explode(F.array(F.struct(F.col("v").alias("u"), F.col("m").alias("v")), F.struct(F.col("u").alias("u"), F.col("m").alias("v")))).alias("e"))
        following = materialize(small.select("e.u", "e.v").where("u <> v").distinct())
        discard(edges)
        edges, seen = following, last
        last = stamp(edges)
        if last == seen:
            break
    else:
        raise RuntimeError(f"components did not settle in {rounds} rounds")
    return edges.select(F.col("u").alias("node"), F.col("v").alias("root"))
