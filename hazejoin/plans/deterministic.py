"""Segment joins of certain strings, by the pigeonhole with k + 1 segments or any larger number."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions import bounds as b


#: Parts that the rows of one segment's text are dealt into, so that a frequent one is no single task's work.
SALTS = 16


def _letter_bits(s: str) -> Column:
    """Of 32 groups of letters, which a string has once (low half) and twice (high half); an edit changes two bits at most."""
    return F.expr(f"aggregate(filter(split({s}, ''), c -> c <> ''), 0L, (a, c) -> a | shiftleft(1L, pmod(ascii(c), 32)) | shiftleft(a & shiftleft(1L, pmod(ascii(c), 32)), 32))")


def _first_starts(g: Column, n: Column, l: Column, m: Column) -> Column:
    """Starts of segment g.x of m = k + 1 if it is the first that matches with x - 1 edits at most before it, and m - x after.

    Walk over the segments, adding each one's edits less one: the sum ends below 0, and where it first does, is such a segment.
    """
    d, left, right = n - l, g["x"] - 1, m - g["x"]
    low = F.greatest(g["start"] + F.greatest(-left, d - right), F.lit(1)).cast("int")
    high = F.least(g["start"] + F.least(left, d + right), n - g["size"] + 1).cast("int")
    return F.when(low <= high, F.sequence(low, high)).otherwise(F.array().cast("array<int>"))


def _met(base: DataFrame, k: int, q: int | None, window: str, first: bool, *carried: str) -> DataFrame:
    """Rows (rid, sid, n, l, x, a.., b..) of BASE rows where one segment of s is found in r; ``carried`` columns come along from both.

    ``first`` looks for a segment of k + 1 only where it can be the first that tells.
    """
    parts = F.lit(k + 1) if q is None else b.segment_count(F.col("n"), k, q)
    index = base.select("sid", F.col("n").alias("l"), F.explode(b.segment_layout(F.col("n"), k, 1, parts)).alias("g"), "s", *(F.col(c).alias(f"b_{c}") for c in carried))
    index = index.select("sid", "l", F.col("g.x").alias("x"), F.substring("s", F.col("g.start"), F.col("g.size")).alias("w"), *(f"b_{c}" for c in carried))
    reach = base.select(F.col("sid").alias("rid"), "s", "n", F.explode(F.sequence(F.greatest(F.col("n") - k, F.lit(0)), F.col("n"))).alias("l"), *(F.col(c).alias(f"a_{c}") for c in carried if c != "s"))
    others = F.lit(k + 1) if q is None else b.segment_count(F.col("l"), k, q)
    spots = reach.withColumn("g", F.explode(b.segment_layout(F.col("l"), k, 1, others)))
    starts = b.window_starts(F.col("g.start"), F.col("g.size"), F.col("n"), F.col("l"), k, window)
    if first and window == "position_aware":
        starts = F.when(others == k + 1, _first_starts(F.col("g"), F.col("n"), F.col("l"), others)).otherwise(starts)
    found = F.array_distinct(F.transform(starts, lambda i: F.substring("s", i, F.col("g.size"))))
    probes = spots.select("rid", "n", "l", F.col("g.x").alias("x"), F.explode(found).alias("w"), *(F.col("s" if c == "s" else f"a_{c}").alias(f"a_{c}") for c in carried))
    return _salted(probes, index, ["l", "x", "w"])


def _salted(left: DataFrame, right: DataFrame, keys: list[str]) -> DataFrame:
    """Rows that meet under ``keys``, s before r; the left ones dealt into SALTS parts, the right ones in each of them.

    Both sides are many times the file that they are listed from, which is what the planner goes by: it must not collect one.
    """
    left = left.withColumn("salt", F.pmod("rid", F.lit(SALTS)).cast("int"))
    right = right.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return left.hint("merge").join(right, [*keys, "salt"]).where("l < n or (l = n and sid < rid)")


def _short(base: DataFrame, k: int, *carried: str) -> DataFrame:
    """Pairs whose s is shorter than k + 1: those meet all lengths in reach."""
    reach = base.select(F.col("sid").alias("rid"), "n", F.explode(F.sequence(F.greatest(F.col("n") - k, F.lit(0)), F.col("n"))).alias("l"), *(F.col(c).alias(f"a_{c}") for c in carried)).where(F.col("l") < k + 1)
    short = base.where(F.col("n") < k + 1).select("sid", F.col("n").alias("l"), *(F.col(c).alias(f"b_{c}") for c in carried))
    return _salted(reach, short, ["l"])


def _enough(met: DataFrame, k: int, q: int | None, *by: str) -> DataFrame:
    """Pairs with at least m - k segments found, with their number and m."""
    m = F.lit(k + 1) if q is None else b.segment_count(F.col("l"), k, q)
    found = met.groupBy("rid", "sid", "l", *by).agg(F.count("*").cast("int").alias("matched")).withColumn("m", m.cast("int"))
    return found.where(F.col("matched") >= F.col("m") - k)


def det_candidates(base: DataFrame, k: int, q: int | None, window: str = "position_aware") -> DataFrame:
    """(rid, sid, matched, m) of BASE rows: s before r by (length, id), lengths within k, at least m - k segments found.

    ``q`` None takes k + 1 segments, else max(k + 1, length // q). Strings shorter than k + 1 meet all lengths in reach.
    """
    found = _enough(_met(base, k, q, window, False), k, q).select("rid", "sid", "matched", "m")
    return found.union(_short(base, k).select("rid", "sid", F.lit(None).cast("int"), F.lit(None).cast("int")))


def det_join(base: DataFrame, k: int, q: int | None = 3, window: str = "position_aware") -> DataFrame:
    """(rid, sid, ed) of all pairs within k edits.

    The strings come along with their segments, so a pair is compared where a segment of it meets, and only similar ones
    are moved again, to be counted. What the letters rule out isn't compared.
    """
    tasks = int(base.sparkSession.conf.get("spark.sql.shuffle.partitions"))  # few rows in one file make many pairs
    marked = base.repartition(tasks, "sid").select("sid", "s", "n", _letter_bits("s").alias("bits"))

    def near(met: DataFrame) -> DataFrame:
        close = met.where(F.bit_count(F.col("a_bits").bitwiseXOR(F.col("b_bits"))) <= 2 * k)
        return close.withColumn("ed", F.levenshtein("a_s", "b_s", k)).where("ed >= 0")

    found = _enough(near(_met(marked, k, q, window, True, "s", "bits")), k, q, "ed").select("rid", "sid", "ed")
    return found.union(near(_short(marked, k, "s", "bits")).select("rid", "sid", "ed"))
