"""Collections of uncertain strings: making, checking and listing their worlds and segments."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import ustring as us
from ..functions.bounds import segment_layout


def as_collection(df: DataFrame, strict: bool = True) -> DataFrame:
    """USTRING rows of (sid, pos): lengths and counts added; null strings left out, malformed ones end the job."""
    good = df.where("pos is not null").withColumn("pos", F.when(us.is_valid(F.col("pos"), strict), F.col("pos")).otherwise(F.raise_error(F.concat(F.lit("not an uncertain string: "), F.col("sid").cast("string")))))
    return good.select(F.col("sid").cast("long").alias("sid"), F.size("pos").alias("len"), "pos", us.uncertain_positions(F.col("pos")).alias("n_unc"), us.world_count(F.col("pos")).alias("n_worlds"))


def lift(df: DataFrame, sid: str = "sid", s: str = "s") -> DataFrame:
    """A collection of certain strings."""
    return as_collection(df.select(F.col(sid).alias("sid"), us.lift_string(F.col(s)).alias("pos")))


def worlds_of(strings: DataFrame) -> DataFrame:
    """(sid, s, p): every possible world of every string."""
    return strings.select("sid", F.explode(us.worlds(F.col("pos"))).alias("w")).select("sid", "w.s", "w.p")


def segment_instances(strings: DataFrame, k: int, q: int, *carried: str) -> DataFrame:
    """(sid, len, x, w, p): the instances of every segment of strings with at least k + 1 letters; ``carried`` columns come along."""
    cut = strings.select("sid", "len", "pos", F.explode(segment_layout(F.col("len"), k, q)).alias("g"), *carried)
    listed = cut.select("sid", "len", F.col("g.x").alias("x"), F.explode(us.worlds(F.slice("pos", F.col("g.start"), F.col("g.size")))).alias("w"), *carried)
    return listed.select("sid", "len", "x", F.col("w.s").alias("w"), "w.p", *carried)


def largest_segment(strings: DataFrame, k: int, q: int) -> DataFrame:
    """``strings`` with ``load``: the most instances that any stretch of a segment's size can have in the string.

    It bounds the index rows and probe rows that a string can make; strings over a cap take the short way.
    """
    size = F.greatest(F.floor(F.col("len") / F.greatest(F.lit(k + 1), F.floor(F.col("len") / q))) + 2, F.lit(1)).cast("int")
    most = F.transform(F.sequence(F.lit(1), F.greatest(F.col("len"), F.lit(1))), lambda i: F.aggregate(F.slice("pos", i, size), F.lit(1.0), lambda n, alts: n * F.size(alts)))
    return strings.withColumn("load", F.array_max(most))
