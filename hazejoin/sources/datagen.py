"""Uncertain collections out of certain ones: neighbours, letter counts a position, and the choice of uncertain positions."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.ustring import alternative, let
from ..operators.collections import as_collection
from ..operators.tables import number_rows

#: Letters folded to 22, by translate().
FOLD_FROM, FOLD_TO = "jqxz", "ikss"


def base_of(values: DataFrame, column: str, at_most: int | None = None) -> DataFrame:
    """BASE rows (sid, s, n): the distinct values of a column, numbered in their order; ``at_most`` takes the first so many."""
    distinct = values.select(F.col(column).alias("s")).where("s is not null").distinct()
    if at_most is not None:
        distinct = distinct.orderBy("s").limit(at_most)
    return number_rows(distinct, "s", "sid").select("sid", "s", F.char_length("s").alias("n"))


def neighbourhood(base: DataFrame, within: int = 4) -> DataFrame:
    """(sid, t): for every string those of its collection within an edit distance, itself among them."""
    from ..plans.deterministic import det_join  # it builds on the operators that build on this

    ways = F.array(F.struct(F.col("rid").alias("sid"), F.col("sid").alias("other")), F.struct("sid", F.col("rid").alias("other")))
    both = det_join(base, within, None).select(F.inline(ways))
    others = both.join(base.select(F.col("sid").alias("other"), F.col("s").alias("t")).hint("merge"), "other").select("sid", "t")
    return others.union(base.select("sid", F.col("s").alias("t")))


def letter_counts(base: DataFrame, near: DataFrame) -> DataFrame:
    """(sid, i, c, cnt): letters at place i (1-based) over a string's neighbours, for the string's own places."""
    spread = near.join(base.select("sid", "n"), "sid").select("sid", "t", F.explode(F.sequence(F.lit(1), F.least(F.char_length("t"), F.col("n")))).alias("i"))
    return spread.where("i <= char_length(t) and i >= 1").groupBy("sid", "i", F.substring("t", F.col("i"), F.lit(1)).alias("c")).agg(F.count("*").alias("cnt"))


def uncertainize(base: DataFrame, theta: float, gamma: int, max_unc: int | None = None, within: int = 4) -> DataFrame:
    """A collection (sid, s, len, pos, n_unc, n_worlds) from BASE rows.

    At each place the string's own letter and the most frequent others are kept, ``gamma`` in all. Of the places with
    two kept letters or more, those with the most distinct letters, then the leftmost, become uncertain: ceil(theta *
    n), at most ``max_unc``. Their letters get their counts' shares; elsewhere the own letter is sure.
    """
    base = base.hint("merge")  # it grows with the collection, so no join below collects it
    counts = letter_counts(base, neighbourhood(base, within)).join(base, "sid").withColumn("own", (F.col("c") == F.substring("s", F.col("i"), F.lit(1))).cast("int"))
    kept = counts.groupBy("sid", "i").agg(F.count("*").alias("letters"), F.slice(F.sort_array(F.collect_list(F.struct((-F.col("own")).alias("o"), (-F.col("cnt")).alias("m"), "c"))), 1, gamma).alias("top"))
    most = F.ceil(F.lit(float(theta)) * F.col("n"))
    most = most if max_unc is None else F.least(most, F.lit(max_unc))
    open_ = kept.where(F.size("top") >= 2).join(base.select("sid", "n"), "sid")
    chosen = open_.withColumn("place", F.row_number().over(Window.partitionBy("sid").orderBy(F.desc("letters"), "i"))).where(F.col("place") <= most)
    total = F.aggregate("top", F.lit(0.0), lambda t, x: t - x["m"])
    shares = F.array_sort(F.transform("top", lambda x: alternative(x["c"], -x["m"] / total)))
    spots = chosen.select("sid", "i", shares.alias("alts")).groupBy("sid").agg(F.map_from_entries(F.collect_list(F.struct("i", "alts"))).alias("open"))
    sure: Column = F.transform(F.sequence(F.lit(1), F.col("n")), lambda i: F.coalesce(F.try_element_at("open", i), F.array(alternative(F.substring("s", i, F.lit(1)), F.lit(1.0)))))
    made = base.join(spots, "sid", "left").select("sid", "s", sure.alias("pos"))
    return as_collection(made).join(base.select("sid", "s"), "sid").select("sid", "s", "len", "pos", "n_unc", "n_worlds")


def _edited(text: Column, e: int, edit) -> Column:
    return let(text, lambda x: F.when((F.col("j") >= e) & (F.char_length(x) > 0), edit(x, e)).otherwise(x))


def plant_variants(base: DataFrame, copies: int = 4, letters: str = "abcdefghijklmnopqrstuvwxyz") -> DataFrame:
    """(s): the distinct base strings and their edited copies; copy j has j edits at places and with letters fixed by arithmetic."""
    rows = base.select((F.col("sid") - 1).alias("b"), "s", F.explode(F.sequence(F.lit(0), F.lit(copies))).alias("j"))

    def edit(text: Column, e: int) -> Column:
        n = F.char_length(text)
        at = F.pmod(31 * F.col("b") + 17 * F.col("j") + 7 * e, n).cast("int")
        kind = F.pmod(F.col("b") + F.col("j") + e, F.lit(3))
        letter = F.substring(F.lit(letters), (F.pmod(5 * F.col("b") + 3 * F.col("j") + e, F.lit(len(letters))) + 1).cast("int"), F.lit(1))
        head, rest, after = F.substring(text, F.lit(1), at), F.substring(text, at + 1, n), F.substring(text, at + 2, n)
        return F.when(kind == 0, F.concat(head, letter, after)).when(kind == 1, F.concat(head, after)).otherwise(F.concat(head, letter, rest))

    text = F.col("s")
    for e in range(1, copies + 1):  # bound by let, for each step uses the text of the one before several times
        text = _edited(text, e, edit)
    return rows.select(text.alias("s")).distinct()


def chop(text: DataFrame, low: int = 20, high: int = 44) -> DataFrame:
    """(sid, s): letters of long strings (id, text), folded and cut into runs of ``high`` whose tails are dropped if shorter than ``low``; lengths low .. high by arithmetic on the run's number."""
    flat = text.select("id", F.translate(F.regexp_replace(F.lower("text"), "[^a-z]", ""), FOLD_FROM, FOLD_TO).alias("t"))
    runs = flat.select("id", "t", F.explode(F.sequence(F.lit(0), F.floor(F.char_length("t") / high).cast("int"))).alias("j"))
    size = F.lit(low) + F.pmod(F.col("id") * 7 + F.col("j") * 13, F.lit(high - low + 1))
    cut = runs.select("id", "j", F.substring("t", (F.col("j") * high + 1).cast("int"), size.cast("int")).alias("s"))
    return cut.where(F.char_length("s") >= low)


def evenly(base: DataFrame, n: int) -> DataFrame:
    """At most ``n`` BASE rows, evenly spaced in order, numbered anew."""
    total = base.count()
    step = max(1, total // n)
    picked = base.where((F.col("sid") - 1) % step == 0).where((F.col("sid") - 1) / step < n)
    return picked.select((F.floor((F.col("sid") - 1) / step) + 1).cast("long").alias("sid"), "s", "n")


def parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return base_of(spark.read.parquet(f"{sf_dir}/part.parquet"), "p_name")


def tokens(spark: SparkSession, sf_dir: str, at_most: int | None = 300) -> DataFrame:
    words = spark.read.parquet(f"{sf_dir}/documents.parquet").where("lang = 'en'").select(F.explode(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0))).alias("w"))
    return base_of(words.where(F.char_length("w").between(8, 12)), "w", at_most)


def customers(spark: SparkSession, sf_dir: str) -> DataFrame:
    return base_of(spark.read.parquet(f"{sf_dir}/customer.parquet").where("c_custkey < 60"), "c_name")


def names(spark: SparkSession, sf_dir: str, bases: int = 1000) -> DataFrame:
    """Shingles of two or three adjacent words, 16 to 22 letters, with planted variants."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").where("lang = 'en'")
    joined = lambda w, k: F.transform(F.when(F.size(w) >= k, F.sequence(F.lit(1), F.size(w) - (k - 1))).otherwise(F.array().cast("array<int>")), lambda i: F.array_join(F.slice(w, i, k), " "))
    listed = let(F.regexp_extract_all(F.lower("text"), F.lit("[a-z]+"), F.lit(0)), lambda w: F.concat(joined(w, 2), joined(w, 3)))
    shingles = docs.select(F.explode(listed).alias("s")).where(F.char_length("s").between(16, 22))
    return base_of(plant_variants(evenly(base_of(shingles, "s"), bases)), "s")


def sequences(spark: SparkSession, sf_dir: str, bases: int = 1000) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(F.col("doc_id").alias("id"), "text")
    planted = plant_variants(evenly(base_of(chop(docs), "s"), bases))
    return base_of(planted.select(F.translate("s", FOLD_FROM, FOLD_TO).alias("s")), "s")


def short_strings(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Short values, their prefixes of one to three letters, and the empty string."""
    read = lambda t, c: spark.read.parquet(f"{sf_dir}/{t}.parquet").select(F.col(c).alias("s"))
    whole = read("region", "r_name").union(read("nation", "n_name")).union(read("part", "p_type")).union(read("customer", "c_mktsegment")).distinct()
    cut = whole.select(F.explode(F.array(F.col("s"), *(F.substring("s", 1, i) for i in (1, 2, 3)), F.lit(""))).alias("s"))
    return base_of(cut, "s")
