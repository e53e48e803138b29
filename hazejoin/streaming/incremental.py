"""The join as strings arrive, and windows over event streams."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.qgram import build_index
from ..operators.tables import shared_dir
from ..plans.config import JoinConfig
from ..plans.join import cascade

USTRING = "sid long, len int, pos array<array<struct<c:string,p:double>>>, n_unc int, n_worlds double"
STATE_STORE = "spark.sql.streaming.stateStore.providerClass"
RESULT = "rid long, sid long, prob double, decided_by string"


def incremental_join(stream: DataFrame, cfg: JoinConfig, root: str):
    """A streaming query that joins each batch with all that came before and with itself, then adds it to the store.

    Stored under ``root``: strings/, index/ and result/, one folder a batch, overwritten if a batch is replayed.
    Arrival takes the place of the order by length, so lengths reach k both ways.
    """

    def batch(df: DataFrame, batch_id: int) -> None:
        spark = df.sparkSession
        at = lambda part, i="*": f"{root}/{part}/batch={i}"
        df.write.mode("overwrite").parquet(at("strings", batch_id))
        new = spark.read.schema(USTRING).parquet(at("strings", batch_id))
        result = cascade(new, new, cfg, True).result
        if batch_id:
            old = spark.read.schema(USTRING).option("basePath", f"{root}/strings").parquet(*(at("strings", i) for i in range(batch_id)))
            index = spark.read.schema("len int, x int, w string, sid long, p double").option("basePath", f"{root}/index").parquet(*(at("index", i) for i in range(batch_id)))
            result = result.union(cascade(new, old, cfg, False, index.select("len", "x", "w", "sid", "p")).result)
        result.write.mode("overwrite").parquet(at("result", batch_id))
        build_index(new.where(F.col("len") >= cfg.k + 1), cfg.k, cfg.q).write.mode("overwrite").parquet(at("index", batch_id))

    return stream.writeStream.foreachBatch(batch).option("checkpointLocation", f"{root}/checkpoint").trigger(availableNow=True).start()


def join_by_batches(strings: DataFrame, cfg: JoinConfig, batches: int = 3) -> DataFrame:
    """All pairs (lo, hi, prob) found by running ``strings`` through the stream in ``batches`` files."""
    spark = strings.sparkSession
    root = f"{shared_dir(spark)}/stream-{uuid.uuid4().hex}"
    for i in range(batches):
        strings.where(F.pmod(F.col("sid"), F.lit(batches)) == i).coalesce(1).write.mode("append").parquet(f"{root}/in")
    stream = spark.readStream.schema(USTRING).option("maxFilesPerTrigger", 1).parquet(f"{root}/in")
    incremental_join(stream, cfg, root).awaitTermination()
    found = spark.read.schema(RESULT).option("recursiveFileLookup", True).parquet(f"{root}/result")
    return found.select(F.least("rid", "sid").alias("lo"), F.greatest("rid", "sid").alias("hi"), "prob")


def _events(spark: SparkSession, sf_dir: str) -> DataFrame:
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    rows = spark.readStream.schema(schema).parquet(f"{sf_dir}/events.parquet*")
    return rows.withColumn("ts", F.col("ts").cast("timestamp"))  # event time needs a zone


def _run(df: DataFrame, mode: str) -> DataFrame:
    """The result of a stream over all that is there. ``complete`` keeps it on the driver, ``complete_files`` in a folder that the tasks write,
    and its state outside the heap."""
    spark = df.sparkSession
    name = f"events_{uuid.uuid4().hex}"
    if mode == "append":
        root = f"{shared_dir(spark)}/{name}"
        df.writeStream.format("parquet").option("path", f"{root}/out").option("checkpointLocation", f"{root}/checkpoint").outputMode("append").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(f"{root}/out")
    if mode == "complete_files":
        root, last = f"{shared_dir(spark)}/{name}", []

        def batch(rows: DataFrame, batch_id: int) -> None:
            last[:] = [f"{root}/out/batch={batch_id}"]
            rows.write.mode("overwrite").parquet(last[0])

        stream = df.writeStream.foreachBatch(batch).option("checkpointLocation", f"{root}/checkpoint").outputMode("complete").trigger(availableNow=True)
        before = spark.conf.get(STATE_STORE, None)
        spark.conf.set(STATE_STORE, "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider")
        try:
            run = stream.start()  # it keeps the settings it starts with
        finally:
            spark.conf.unset(STATE_STORE) if before is None else spark.conf.set(STATE_STORE, before)
        run.awaitTermination()
        return spark.read.schema(df.schema).parquet(*last) if last else spark.createDataFrame([], df.schema)
    df.writeStream.format("memory").queryName(name).option("checkpointLocation", f"{shared_dir(spark)}/{name}").outputMode(mode).trigger(availableNow=True).start().awaitTermination()
    return spark.table(name)


def tumbling(spark: SparkSession, sf_dir: str, size: str = "1 hour") -> DataFrame:
    """Counts and sums of event values by hour and type; results of few groups are kept in memory as complete output."""
    agg = _events(spark, sf_dir).withWatermark("ts", "10 minutes").groupBy(F.window("ts", size).alias("w"), "event_type").agg(F.count("*").alias("n"), F.round(F.sum("value"), 4).alias("total"))
    return _run(agg.select(F.col("w.start").alias("start"), "event_type", "n", "total"), "complete")


def sliding(spark: SparkSession, sf_dir: str, size: str = "1 hour", slide: str = "15 minutes") -> DataFrame:
    agg = _events(spark, sf_dir).withWatermark("ts", "10 minutes").groupBy(F.window("ts", size, slide).alias("w")).agg(F.count("*").alias("n"))
    return _run(agg.select(F.col("w.start").alias("start"), "n"), "complete")


def sessions(spark: SparkSession, sf_dir: str, gap: str = "30 minutes") -> DataFrame:
    """Sessions by user; there are nearly as many as events, so no more than a task's share of them is in one place."""
    agg = _events(spark, sf_dir).withWatermark("ts", "10 minutes").groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count("*").alias("n"))
    return _run(agg.select(F.col("w.start").alias("start"), F.col("w.end").alias("finish"), "user_id", "n"), "complete_files")


def deduplicated(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The ids of events that arrive twice, each once within the watermark."""
    twice = _events(spark, sf_dir).union(_events(spark, sf_dir))
    return _run(twice.withWatermark("ts", "10 minutes").dropDuplicatesWithinWatermark(["event_id"]).select("event_id"), "append")


def interval_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Stream against stream: a user's purchase and the clicks of the hour before it."""
    left = _events(spark, sf_dir).where("event_type = 'purchase'").withWatermark("ts", "10 minutes").select(F.col("event_id").alias("purchase"), F.col("user_id").alias("buyer"), F.col("ts").alias("at"))
    right = _events(spark, sf_dir).where("event_type = 'click'").withWatermark("ts", "10 minutes").select(F.col("event_id").alias("click"), "user_id", "ts")
    return _run(left.join(right, F.expr("buyer = user_id AND ts <= at AND ts >= at - INTERVAL 1 HOUR")).select("purchase", "click"), "append")
