"""Order MinHash fingerprints with DataFrame functions alone.

A text is a row of word pieces of up to four letters. Its k-mers, numbered by occurrence so that repeats differ, get
random values on a circle. Component j of a fingerprint starts at the j-th of m even points of the circle, takes the
next k-mers up (the minimal ones under the order that is rotated there), puts them in text order and hashes them. The share of
equal components then follows both the common k-mers and their order, as edit distance does.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import let, materialize, ordered, row_hash, text_of

K, PER_TUPLE, COMPONENTS = 3, 2, 64
_SPOT_BITS = 27  # more pieces than any text that Spark can hold
_SPOT = (1 << _SPOT_BITS) - 1


def _grams(pieces: Column) -> Column:
    """For each k-mer, by position: its hash in the high bits over the position in the low ones."""
    count = F.when(F.size(pieces) >= K, F.size(pieces) - (K - 1)).otherwise(F.least(F.size(pieces), F.lit(1)))
    gram = lambda i: F.shiftleft(F.shiftrightunsigned(F.xxhash64(*(F.get(pieces, i + j) for j in range(K))), _SPOT_BITS), _SPOT_BITS).bitwiseOR(i.cast("long"))
    return F.when(count > 0, F.transform(F.sequence(F.lit(0), count - 1), gram)).otherwise(F.array().cast("array<bigint>"))


def _numbered(sorted_grams: Column) -> Column:
    """For each k-mer: a random point of the circle for (k-mer, occurrence), over its position.

    In the sorted array a k-mer's occurrences stand together in text order; the number of equal ones before is found
    by doubling steps back, and only where the one before is equal.
    """
    steps = F.array(*(F.lit(1 << b) for b in range(_SPOT_BITS - 1, -1, -1)))
    gram = lambda i: F.shiftright(F.get(sorted_grams, i), _SPOT_BITS)

    def point(x: Column, i: Column) -> Column:
        own = F.shiftright(x, _SPOT_BITS)
        back = lambda j, s: F.when((i - (j + s) >= 0) & (gram(i - (j + s)) == own), j + s).otherwise(j)
        number = F.when((i > 0) & (gram(i - 1) == own), F.aggregate(steps, F.lit(0), back)).otherwise(F.lit(0))
        value = F.shiftrightunsigned(F.xxhash64(own, number), _SPOT_BITS + 1)
        return F.shiftleft(value, _SPOT_BITS).bitwiseOR(x.bitwiseAND(F.lit(_SPOT)))

    return F.transform(sorted_grams, point)


def _components(circle: Column, grams: Column) -> Column:
    """The fingerprint, as COMPONENTS 32-bit numbers; all 0 for a text without words."""
    size = F.size(circle)
    steps = F.filter(F.array(*(F.lit(1 << b) for b in range(_SPOT_BITS - 1, -1, -1))), lambda s: s <= size)
    ring = 1 << (63 - _SPOT_BITS)

    def component(j: Column) -> Column:
        mark = F.shiftleft(j.cast("long") * F.lit(ring // COMPONENTS), _SPOT_BITS)
        first = F.aggregate(steps, F.lit(0), lambda below, s: F.when((below + s <= size) & (F.get(circle, below + s - 1) < mark), below + s).otherwise(below))
        spot = lambda e: F.get(circle, F.pmod(first + e, size)).bitwiseAND(F.lit(_SPOT)).cast("int")
        gram = lambda p: F.shiftright(F.get(grams, p), _SPOT_BITS)
        spots = F.sort_array(F.array_distinct(F.array(*(spot(e) for e in range(PER_TUPLE)))))
        return let(spots, lambda at: F.xxhash64(*(gram(F.get(at, F.lit(e))) for e in range(PER_TUPLE))).bitwiseAND(F.lit(0xFFFFFFFF)))

    numbers = F.transform(F.sequence(F.lit(0), F.lit(COMPONENTS - 1)), component)
    return F.when(size > 0, numbers).otherwise(F.array_repeat(F.lit(0).cast("long"), COMPONENTS))


def fingerprint(df: DataFrame, text: str, out: str) -> DataFrame:
    """``df`` with column ``out``, the fingerprint of column ``text`` as an array of 32-bit numbers (null text: as empty)."""
    a, b, c = (f"_{out}_{s}" for s in ("pieces", "grams", "sorted"))
    step = df.withColumn(a, F.regexp_extract_all(F.coalesce(F.col(text), F.lit("")), F.lit(r"\S{1,4}"), F.lit(0)))
    step = step.withColumn(b, let(F.col(a), _grams)).drop(a)
    step = step.withColumn(c, let(F.sort_array(F.col(b)), lambda s: F.sort_array(_numbered(s))))
    both = F.struct(F.col(c).alias("circle"), F.col(b).alias("grams"))
    return step.withColumn(out, let(both, lambda x: let(x["circle"], lambda circle: let(x["grams"], lambda grams: _components(circle, grams))))).drop(b, c)


def as_text(numbers: Column) -> Column:
    """Eight lowercase hex digits a component."""
    return F.lower(F.array_join(F.transform(numbers, lambda x: F.lpad(F.hex(x), 8, "0")), ""))


def likeness(a: Column, b: Column) -> Column:
    """Share of equal components, 0 to 1."""
    return F.size(F.filter(F.zip_with(a, b, lambda x, y: x == y), lambda same: same)) / F.lit(float(COMPONENTS))


KEY = ["has_id", "doc", "row"]


def keyed(docs: DataFrame) -> DataFrame:
    """KEY and text: rows without an id come before all others; rows that repeat an id are told apart by a hash of their texts."""
    return text_of(docs).select(F.col("doc_id").isNotNull().alias("has_id"), F.coalesce("doc_id", F.lit(0)).alias("doc"), row_hash().alias("row"), "text")


def followers(docs: DataFrame) -> DataFrame:
    """KEY, copies (rows with that KEY), and before (a KEY) and before_half: the document that a document follows in descending order, and half its letters.

    Keys and lengths alone are put in ranges; within a range a window looks one row on, and between ranges the first
    row of each goes to the one before it (as many rows as ranges). The last document is followed by the first.
    """
    slim = docs.groupBy(*KEY).agg(F.max(F.floor(F.char_length("text") / 2)).cast("long").alias("half"), F.count("*").alias("copies"))
    ranged = ordered(slim, KEY)
    heads = ranged.groupBy("pid").agg(F.min(F.struct(*KEY, "half")).alias("head"))
    everyone = Window.partitionBy(F.lit(0)).orderBy("pid").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    onward = heads.select("pid", F.coalesce(F.lead("head").over(Window.partitionBy(F.lit(0)).orderBy("pid")), F.first("head").over(everyone)).alias("head"))
    inside = Window.partitionBy("pid").orderBy(*KEY)
    ranged = ranged.withColumn("next", F.lead(F.struct(*KEY, "half")).over(inside)).join(F.broadcast(onward), "pid")
    before = F.coalesce("next", "head")
    return ranged.select(*KEY, "copies", F.struct(*(before[k].alias(k) for k in KEY)).alias("before"), before["half"].alias("before_half"))


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next of every document.

    The edited text ends in the start of the next document's text (descending doc_id; after the last the first)
    instead of its own second half. Texts move once, and of each text the part that the document before it takes.
    Null texts are empty; texts without words have equal fingerprints of zeros. Documents without an id come last in
    that order; rows that repeat an id stand by a hash of their texts, and those that repeat both stand in one place
    and get equal rows. Texts of any length are taken whole. An empty table gives an empty one; other columns play no part.
    """
    own = keyed(docs)
    whole = own.groupBy(*KEY).agg(F.min("text").alias("text"))  # the same for both of its readers, which share its shuffle
    placed = whole.join(followers(own), KEY)
    next_key = F.struct(*KEY)
    heads = placed.select("before.*", next_key.alias("next"), F.substring(F.col("text"), F.lit(1), F.col("before_half").cast("int")).alias("head"))
    pairs = placed.select(*KEY, "copies", "text").join(heads, KEY).withColumn("n_chars", F.char_length("text").cast("long"))
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = F.concat(F.substring(F.col("text"), F.lit(1), F.col("n_chars").cast("int") - half), F.substring(F.col("head"), F.lit(1), half))
    pairs = pairs.select(*KEY, "copies", "next", "n_chars", "text", edited.alias("edited"))
    signed = fingerprint(fingerprint(pairs, "text", "a"), "edited", "b")
    table = materialize(signed.select(*KEY, "copies", "next", "n_chars", F.sha2("edited", 256).alias("edited_sha256"), "a", "b"))
    following = table.select(*(F.col(k).alias(f"next_{k}") for k in KEY), F.col("a").alias("c"))
    both = table.select("*", *(F.col("next")[k].alias(f"next_{k}") for k in KEY)).join(following, [f"next_{k}" for k in KEY])
    every = F.explode(F.array_repeat(F.lit(0), F.col("copies").cast("int")))  # rows that repeat id and text
    return both.withColumn("copy", every).select(
        F.when(F.col("has_id"), F.col("doc")).alias("doc_id"), "n_chars", "edited_sha256", as_text(F.col("a")).alias("fingerprint"), as_text(F.col("b")).alias("edited_fingerprint"),
        likeness(F.col("a"), F.col("b")).alias("near_edited"), likeness(F.col("a"), F.col("c")).alias("near_next"),
    )
