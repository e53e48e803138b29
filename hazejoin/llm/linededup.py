"""Repeated lines across a corpus: an edit-distance join of distinct lines over segments, and the clean-up it allows.

Lines within ``threshold`` edits share one of threshold + 1 segments, at a place that the lengths bound. So every
distinct line is put under the hashes of its segments and looks up those of its own substrings that could be another
line's segment; what meets is checked by a banded bit-parallel edit distance. Lines of ``threshold`` letters or fewer
have empty segments, which meet every line in reach of their length.

A line is known by two 64-bit hashes. Candidates go by the first alone; texts are compared, and links, classes and
counts go by both, so lines that share one hash are never taken for equal.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import components, materialize, text_of

THRESHOLD, MIN_CHARS = 2, 1


def segments(length: int, threshold: int) -> list[tuple[int, int]]:
    """(start, size) of threshold + 1 segments as even as can be, the longer ones last."""
    parts = threshold + 1
    size, more = divmod(length, parts)
    out, at = [], 0
    for i in range(parts):
        own = size + (i >= parts - more)
        out.append((at, own))
        at += own
    return out


def windows(own: int, other: int, threshold: int) -> Iterator[tuple[int, int, int]]:
    """(segment, start, size) of the substrings of a line of ``own`` letters that can equal a segment of one of ``other`` <= ``own``.

    If segment i is the first that no edit touches, at most i edits lie before it and threshold - i after it, seen
    from either end; both limits hold at once.
    """
    shift = own - other
    for i, (at, size) in enumerate(segments(other, threshold)):
        rest = threshold - i
        low = max(at - i, at + shift - rest, 0)
        high = min(at + i, at + shift + rest, own - size)
        for start in range(low, high + 1):
            yield i, start, size


def within(a: str, b: str, threshold: int) -> bool:
    """Whether the edit distance of two strings is at most ``threshold``.

    What both begin or end with is left out. Column j of the table keeps the vertical differences of the rows j -
    threshold .. j + threshold as bits, moved down by one row at each column; cells outside count as too far.
    """
    if abs(len(a) - len(b)) > threshold:
        return False
    low, high = 0, min(len(a), len(b))
    while low < high:  # longest common prefix, by halves
        mid = (low + high + 1) // 2
        low, high = (mid, high) if a[low:mid] == b[low:mid] else (low, mid - 1)
    a, b = a[low:], b[low:]
    low, high = 0, min(len(a), len(b))
    while low < high:
        mid = (low + high + 1) // 2
        low, high = (mid, high) if a[len(a) - mid : len(a) - low] == b[len(b) - mid : len(b) - low] else (low, mid - 1)
    a, b = a[: len(a) - low], b[: len(b) - low]
    if not a or not b:
        return len(a) + len(b) <= threshold
    t = threshold
    places: dict[str, int] = {}
    for i, c in enumerate(a):
        places[c] = places.get(c, 0) | 1 << (i + t)  # row i + 1 of column 1 is bit i + t
    width = 2 * t + 1
    full = (1 << width) - 1
    gap = abs(len(a) - len(b))
    plus = full & ~((1 << (t + 1)) - 1)  # column 0: rows above 0 grow by one, rows up to 0 fall
    minus = full & ~plus
    diagonal = 0
    for j, c in enumerate(b):
        plus, minus = plus >> 1 | 1 << (width - 1), minus >> 1
        same = places.get(c, 0) >> j & full
        level = ((same & plus) + plus ^ plus | same | minus) & full
        right_plus = minus | full & ~(level | plus)
        right_minus = level & plus
        diagonal += not level >> t & 1
        if diagonal - gap > t:
            return False
        above_plus, above_minus = (right_plus << 1 | 1) & full, right_minus << 1 & full
        plus, minus = above_minus | full & ~(level | above_plus), level & above_plus
    rows = len(a) - len(b)
    if rows > 0:
        moved = full & ((1 << (t + rows + 1)) - 1) & ~((1 << (t + 1)) - 1)
        diagonal += (plus & moved).bit_count() - (minus & moved).bit_count()
    elif rows < 0:
        moved = full & ((1 << (t + 1)) - 1) & ~((1 << (t + rows + 1)) - 1)
        diagonal -= (plus & moved).bit_count() - (minus & moved).bit_count()
    return diagonal <= t


ID = ["line_id", "line_id2"]


def _clean_lines(docs: DataFrame, min_chars: int) -> DataFrame:
    """doc_id, row, line_no, line (without blanks around it), line_id, line_id2 of every line of at least ``min_chars``.

    ``row``, a hash of the whole text, tells rows that repeat a doc_id apart.
    """
    cut = text_of(docs).select("doc_id", F.xxhash64("text").alias("row"), F.posexplode(F.split("text", "\n", -1)).alias("line_no", "raw"))
    cut = cut.select("doc_id", "row", "line_no", F.btrim("raw", F.lit(" \t\r")).alias("line")).where(F.char_length("line") >= min_chars)
    return cut.withColumns({"line_id": F.xxhash64("line"), "line_id2": F.xxhash64(F.lit(7), "line")})


def signatures(lines: list[str]) -> np.ndarray:
    """64 bits a line: for each hash value of two letters in a row, whether their number is odd.

    An edit takes away and adds at most two such pairs each, so lines within t edits differ in at most 4t bits.
    """
    out = [np.zeros(0, np.uint64)]
    for at in range(0, len(lines), 2000):
        some = lines[at : at + 2000]
        codes = np.frombuffer("".join(some).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.uint64)
        owner = np.repeat(np.arange(len(some)), [len(x) for x in some])
        mixed = (codes[:-1] * np.uint64(0x9E3779B97F4A7C15) + codes[1:] * np.uint64(0xC2B2AE3D27D4EB4F)) >> np.uint64(58)
        inside = owner[1:] == owner[:-1]
        odd = np.bincount((owner[1:] * 64 + mixed.astype(np.int64))[inside], minlength=64 * len(some)) & 1
        out.append(np.packbits(odd.astype(np.uint8).reshape(-1, 64), axis=1, bitorder="little").view("<u8").ravel())
    return np.concatenate(out)


def distinct_lines(docs: DataFrame, min_chars: int = MIN_CHARS) -> DataFrame:
    """line_id, line_id2, line and sig of every distinct line; repeats within a batch are left out before the shuffle."""

    def once(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            _, first = np.unique(np.stack([batch.column(0).to_numpy(), batch.column(1).to_numpy()], axis=1), axis=0, return_index=True)
            few = batch.take(pa.array(np.sort(first)))
            sig = signatures(few.column(2).to_pylist()).view(np.int64)
            yield pa.RecordBatch.from_arrays([*few.columns, pa.array(sig)], names=[*ID, "line", "sig"])

    few = _clean_lines(docs, min_chars).select(*ID, "line").mapInArrow(once, "line_id long, line_id2 long, line string, sig long")
    # dealt by line_id alone, as the joins ask for anyway, and the struct keeps its fields together: so all uses have
    # one plan and share its shuffle
    whole = few.where("line_id is not null").repartition("line_id").groupBy(*ID).agg(F.min(F.struct("line", "sig")).alias("body"))
    return whole.select(*ID, "body.line", "body.sig")


def _keys(threshold: int, probing: bool):
    """Rows (key, owner, sig): a line's segments or, ``probing``, the windows in which another line's segment can be found, but for its own segments."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        kept: dict[int, list] = {}
        for batch in batches:
            ids, lines = batch.column(0).to_numpy(), batch.column(1).to_pylist()
            counts, keys = [], []
            for line in lines:
                n = len(line)
                spots = kept.get(n)
                if spots is None:
                    spots = [(n << 4 | i, at, at + size) for i, (at, size) in enumerate(segments(n, threshold))]
                    if probing:
                        own = set(spots)
                        spots = [w for other in range(max(n - threshold, 1), n + 1) for w in ((other << 4 | i, at, at + size) for i, at, size in windows(n, other, threshold)) if w not in own]
                    kept[n] = spots
                keys += [xxh64_intdigest(line[a:b], seed) for seed, a, b in spots]
                counts.append(len(spots))
            if len(kept) > 20_000:
                kept.clear()
            of = np.repeat(np.arange(len(lines)), counts)
            yield pa.RecordBatch.from_arrays([pa.array(np.array(keys, "<u8").view(np.int64)), pa.array(ids[of]), pa.array(batch.column(2).to_numpy()[of])], names=["key", "owner", "sig"])

    return run


def line_links(lines: DataFrame, threshold: int = THRESHOLD) -> DataFrame:
    """Pairs (x, x2, y, y2) of ids of distinct lines (line_id, line_id2, line, sig) within ``threshold`` edits of each other.

    Lines that meet must agree in length, by construction, and in signature, within the join: of many lines that
    share a segment only pairs that can be close leave it. A line's own segments are both looked up and found, so
    they are dealt once and met with each other; only its other windows are rows of their own.
    """
    index = lines.select("line_id", "line", "sig").mapInArrow(_keys(threshold, False), "key long, owner long, sig long")
    probe = lines.select("line_id", "line", "sig").mapInArrow(_keys(threshold, True), "key long, owner long, sig long")

    def meet(other: DataFrame, once: bool) -> DataFrame:
        a, b = index.toDF("key", "x", "x_sig"), other.toDF("key", "y", "y_sig")
        close = F.bit_count(F.col("x_sig").bitwiseXOR(F.col("y_sig"))) <= 4 * threshold
        differ = F.col("x") < F.col("y") if once else F.col("x") != F.col("y")
        return a.join(b, (a["key"] == b["key"]) & differ & close).select(F.least("x", "y").alias("x"), F.greatest("x", "y").alias("y"))

    met = meet(index, True).union(meet(probe, False)).distinct()

    def check(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            near = [within(a, b, threshold) for a, b in zip(batch.column(4).to_pylist(), batch.column(5).to_pylist(), strict=True)]
            yield batch.filter(pa.array(near, pa.bool_())).select(["x", "x2", "y", "y2"])

    left = met.join(lines.select(F.col("line_id").alias("x"), F.col("line_id2").alias("x2"), F.col("line").alias("a")), "x")
    both = left.join(lines.select(F.col("line_id").alias("y"), F.col("line_id2").alias("y2"), F.col("line").alias("b")), "y")
    return both.select("x", "x2", "y", "y2", "a", "b").mapInArrow(check, "x long, x2 long, y long, y2 long")


def _linked(pairs: DataFrame) -> DataFrame:
    """line_id, line_id2, root (the same two of the class's least line), n_links of every line that has links."""
    ends = pairs.select(F.explode(F.array(F.struct(F.col("x").alias("line_id"), F.col("x2").alias("line_id2")), F.struct(F.col("y").alias("line_id"), F.col("y2").alias("line_id2")))).alias("e")).select("e.*")
    nodes = materialize(ends.groupBy(*ID).agg(F.count("*").alias("n_links")).withColumn("node", F.monotonically_increasing_id()))
    a = nodes.select(F.col("line_id").alias("x"), F.col("line_id2").alias("x2"), F.col("node").alias("a"))
    b = nodes.select(F.col("line_id").alias("y"), F.col("line_id2").alias("y2"), F.col("node").alias("b"))
    roots = components(pairs.join(a, ["x", "x2"]).join(b, ["y", "y2"]).select("a", "b"))
    return nodes.join(roots, "node", "left").select(*ID, F.coalesce("root", "node").alias("root"), "n_links")


def _classes(docs: DataFrame, threshold: int, min_chars: int) -> DataFrame:
    """doc_id, row, line_no, n_chars, head (doc_id, row, line_no of its class's first line), n_links of every line."""
    linked = _linked(materialize(line_links(distinct_lines(docs, min_chars), threshold)))
    spots = materialize(_clean_lines(docs, min_chars).select("doc_id", "row", "line_no", *ID, F.char_length("line").alias("n_chars")))
    first = spots.groupBy(*ID).agg(F.min(F.struct("doc_id", "row", "line_no")).alias("first"), F.count("*").alias("uses"))
    named = first.join(linked, ID, "left").withColumn("n_links", F.coalesce("n_links", F.lit(0)))
    heads = named.where("root is not null").groupBy("root").agg(F.min("first").alias("head"))
    known = named.where("root is not null").join(heads, "root").select(*ID, "head", "n_links").union(named.where("root is null").select(*ID, F.col("first").alias("head"), "n_links"))
    return spots.join(known, ID).drop(*ID)


def _is_first() -> Column:
    return F.struct("doc_id", "row", "line_no").eqNullSafe(F.col("head"))


def repeated_lines(docs: DataFrame, threshold: int = THRESHOLD, min_chars: int = MIN_CHARS) -> DataFrame:
    """Every line of at least ``min_chars`` letters: doc_id, line_no, n_chars, class_doc, class_line, n_links, repeated.

    A class holds equal lines and those reachable over links; its first line by (doc_id, line_no) gives class_doc
    and class_line, all others are ``repeated``. ``n_links`` counts other texts within ``threshold`` edits. Blanks
    around a line don't count; empty lines, null and empty texts and empty tables give no row. Null ids come first.
    Rows that repeat a doc_id with another text are documents of their own, in the order of a hash of their texts;
    rows that repeat both are one document. Lines of any length are compared whole. Other columns play no part.
    """
    found = _classes(docs, threshold, min_chars)
    return found.select("doc_id", "line_no", "n_chars", F.col("head.doc_id").alias("class_doc"), F.col("head.line_no").alias("class_line"), F.col("n_links").cast("long").alias("n_links"), (~_is_first()).alias("repeated"))


def drop_repeated_lines(docs: DataFrame, threshold: int = THRESHOLD, min_chars: int = MIN_CHARS) -> DataFrame:
    """``docs`` without the lines that repeat an earlier one (see ``repeated_lines`` for ids that are null or repeat).

    A document of such lines only keeps an empty text, and a null text stays null. n_chars, where there is one, follows
    the text; all other columns stay, whatever they are called. An empty table gives an empty one.
    """
    own = "_" * (1 + max(map(len, docs.columns)))  # no column of docs begins like that
    gone = _classes(docs, threshold, min_chars).where(~_is_first()).groupBy("doc_id", "row").agg(F.collect_set("line_no").alias(own + "gone"))
    gone = gone.withColumnsRenamed({"doc_id": own + "id", "row": own + "row"})
    same = docs["doc_id"].cast("long").eqNullSafe(gone[own + "id"]) & (F.xxhash64(F.coalesce(docs["text"], F.lit(""))) == gone[own + "row"])
    kept = F.array_join(F.filter(F.split("text", "\n", -1), lambda line, i: ~F.array_contains(own + "gone", i)), "\n")
    part = F.col(own + "gone").isNotNull()
    new = {"text": F.when(part, kept).otherwise(F.col("text"))}
    if "n_chars" in docs.columns:
        new["n_chars"] = F.when(part, F.char_length(kept).cast(docs.schema["n_chars"].dataType)).otherwise(F.col("n_chars"))
    return docs.join(gone, same, "left").withColumns(new).select(*docs.columns)
