"""Near duplicates by SimHash fingerprints and a generalised pigeonhole search over unequal bit groups."""

from __future__ import annotations

from collections.abc import Iterator
from itertools import accumulate, combinations
from math import comb

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import components, keep_rows, materialize, row_hash, text_of

BITS = 64


def shingles(text: str, width: int, seed: int = 42) -> np.ndarray:
    """XXH64 of the shingles of ``width`` words, repeats included; all words are one shingle where they are fewer.

    Only A-Z are lower-cased; words are runs of anything but blanks and the controls from tab to carriage return.
    """
    from xxhash import xxh64_intdigest

    words = text.encode().lower().split()  # of bytes: just the ASCII letters and blanks
    joined = b" ".join(words)
    ends = list(accumulate((len(w) + 1 for w in words), initial=0))
    k = max(1, min(width, len(words)))
    return np.array([xxh64_intdigest(joined[a : b - 1], seed) for a, b in zip(ends, ends[k:], strict=False)], "<u8")


def majority(hashes: np.ndarray) -> int:
    if not len(hashes):
        return 0
    ones = np.unpackbits(hashes.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def simhash(text: str, width: int = 4, seed: int = 42) -> int:
    """The majority bits of the shingles of ``width`` words; no words: 0."""
    return majority(shingles(text, width, seed))


def fingerprints(docs: DataFrame, width: int = 4) -> DataFrame:
    """doc_id and fp, a document's fingerprint as a signed long."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            fps = np.array([simhash(t, width) for t in batch.column(1).to_pylist()], "<u8").view(np.int64)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(fps)], names=["doc_id", "fp"])

    return text_of(docs).mapInArrow(run, "doc_id long, fp long")


def bit_statistics(fps: DataFrame) -> tuple[int, np.ndarray]:
    """Number of rows and the 64 x 64 counts of bits set together; each task sends one matrix, whatever its rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        both = np.zeros((BITS, BITS))
        n = 0
        for batch in batches:
            x = np.unpackbits(batch.column(0).to_numpy().astype("<i8").view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").astype(np.float32)
            both += x.T @ x
            n += len(x)
        i, j = np.indices((BITS, BITS))
        yield pa.RecordBatch.from_arrays([pa.array([*(i * BITS + j).ravel().tolist(), -1]), pa.array([*both.ravel().astype(np.int64).tolist(), n])], names=["cell", "n"])

    rows = fps.select("fp").mapInArrow(run, "cell long, n long").groupBy("cell").agg(F.sum("n").alias("n")).collect()
    found = {r["cell"]: r["n"] for r in rows}
    n = found.pop(-1, 0)
    return n, np.array([found.get(c, 0) for c in range(BITS * BITS)], float).reshape(BITS, BITS)


def bit_groups(n: int, both: np.ndarray, m: int) -> list[list[int]]:
    """``m`` groups of bits, as even as can be; each takes in, one by one, the bit most correlated with those it has."""
    mean = np.diag(both) / max(n, 1)
    sd = np.sqrt(np.maximum(mean * (1 - mean), 1e-9))
    corr = np.abs(both / max(n, 1) - np.outer(mean, mean)) / np.outer(sd, sd)
    free, groups = set(range(BITS)), []
    for size in (BITS // m + (i < BITS % m) for i in range(m)):
        left = sorted(free)
        own = [max(left, key=lambda b: (corr[b, left].sum(), -b))]
        while len(own) < size:
            rest = [b for b in left if b not in own]
            own.append(max(rest, key=lambda b: (corr[b, own].sum(), -b)))
        free -= set(own)
        groups.append(sorted(own))
    return groups


def close_pairs(n: int, both: np.ndarray, group: list[int], most: int) -> list[float]:
    """Estimated pairs that differ in at most 0, 1, ... ``most`` bits of the group, from how often each bit agrees.

    Bits count as independent, but a group of correlated bits counts as fewer: by the mean squared correlation.
    """
    mean = np.diag(both)[group] / max(n, 1)
    sd = np.sqrt(np.maximum(mean * (1 - mean), 1e-9))
    corr = (both[np.ix_(group, group)] / max(n, 1) - np.outer(mean, mean)) / np.outer(sd, sd)
    own = len(group) / max(1e-9, (corr**2).sum())  # 1 for independent bits
    differ = 2 * mean * (1 - mean)
    chance = np.zeros(len(group) + 1)
    chance[0] = 1.0
    for d in differ:
        chance[1:] = chance[1:] * (1 - d) + chance[:-1] * d
        chance[0] *= 1 - d
    return [n * n / 2 * min(1.0, float(chance[: e + 1].sum())) ** max(0.2, own) for e in range(most + 1)]


def allocate(n: int, both: np.ndarray, threshold: int, largest: int = 6, probe_cost: float = 4.0) -> list[tuple[list[int], int]]:
    """Bit groups with thresholds, of least estimated cost.

    Fingerprints within ``threshold`` bits lie within t bits in some group wherever the t + 1 sum to threshold + 1
    over the groups; a threshold of -1 leaves a group out. For each number of groups a dynamic program over (groups,
    budget) finds the thresholds of the least cost: estimated candidate pairs, plus ``probe_cost`` for each probe row.
    """
    best: tuple[float, list] = (float("inf"), [])
    for m in range(2, largest + 1):
        groups = bit_groups(n, both, m)
        table: dict[int, tuple[float, list]] = {0: (0.0, [])}
        for group in groups:
            pairs, following = close_pairs(n, both, group, threshold), {}
            for used, (cost, picked) in table.items():
                for t in range(-1, threshold - used + 1):
                    probes = sum(comb(len(group), j) for j in range(t + 1))
                    if probes > 3000:
                        break
                    total = cost + (pairs[t] + probe_cost * n * (probes + 1) if t >= 0 else 0)
                    if used + t + 1 not in following or total < following[used + t + 1][0]:
                        following[used + t + 1] = (total, [*picked, (group, t)])
            table = following
        if threshold + 1 in table and table[threshold + 1][0] < best[0]:
            best = table[threshold + 1]
    return [(group, t) for group, t in best[1] if t >= 0]


def _probes(part: int, own: Column, near: list[int]) -> Column:
    return F.transform(F.array(*map(F.lit, near)), lambda v: F.struct(F.lit(part).alias("part"), own.bitwiseXOR(v).alias("key")))


def links(fps: DataFrame, threshold: int = 4) -> DataFrame:
    """Pairs (x, y) with x < y of distinct fingerprints (column fp) that differ in at most ``threshold`` bits.

    Each group of bits is an exact key on one side and all keys within its threshold on the other; a candidate pair
    is checked within the join, so only links leave it. Skewed keys are split by the join itself.
    """
    n, both = bit_statistics(fps)
    plan = allocate(n, both, threshold)
    signed = lambda v: v - (1 << 64) if v >> 63 else v
    keys, probes = [], []
    for i, (group, t) in enumerate(plan):
        mask = F.lit(signed(sum(1 << b for b in group)))
        near = [signed(sum(1 << b for b in bits)) for j in range(t + 1) for bits in combinations(group, j)]
        own = F.col("fp").bitwiseAND(mask)
        keys.append(F.struct(F.lit(i).alias("part"), own.alias("key")))
        probes.append(_probes(i, own, near))
    index = fps.select(F.col("fp").alias("x"), F.explode(F.array(*keys)).alias("k")).select("x", "k.part", "k.key")
    probe = fps.select(F.col("fp").alias("y"), F.explode(F.flatten(F.array(*probes))).alias("k")).select("y", "k.part", "k.key")
    near = F.bit_count(F.col("x").bitwiseXOR(F.col("y"))) <= threshold
    found = index.hint("merge").join(probe, (index["part"] == probe["part"]) & (index["key"] == probe["key"]) & (F.col("x") < F.col("y")) & near)
    return found.select("x", "y").distinct()


def near_duplicates(docs: DataFrame, threshold: int = 4, width: int = 4) -> DataFrame:
    """doc_id, fp and component_id: the smallest doc_id reachable over links of at most ``threshold`` differing bits.

    Equal fingerprints are one node, so copies cost nothing more; empty and blank texts share the fingerprint 0 and
    link like any other. Null texts count as empty. Repeated rows stay; so do rows without an id, which count as larger
    than all ids (a component of such rows only has none). Texts of any length are taken whole, an empty table gives an
    empty one, and other columns play no part.
    """
    own = materialize(fingerprints(docs, width))
    nodes = materialize(own.groupBy("fp").agg(F.min("doc_id").alias("first")))
    pairs = links(nodes.select("fp"), threshold)
    roots = components(pairs.select(F.col("x").alias("a"), F.col("y").alias("b"))).withColumnRenamed("node", "fp")
    placed = nodes.join(roots, "fp", "left").select("fp", "first", F.coalesce("root", "fp").alias("root"))
    lowest = placed.groupBy("root").agg(F.min("first").alias("component_id"))
    named = placed.join(lowest, "root").select("fp", "component_id")
    return own.join(named, "fp").select("doc_id", "fp", "component_id")


def min_bands(own: np.ndarray, count: int, rows: int) -> np.ndarray:
    """Keys of ``count`` bands, each of the least values of the hashes under ``rows`` orders; none for an empty set."""
    if not len(own):
        return np.zeros(0, np.uint64)
    draw = np.random.default_rng(11)
    order, mix = (draw.integers(0, 2**64, count * rows, np.uint64) | np.uint64(1) for _ in range(2))
    least = np.array([(own * a).min() for a in order]) * mix
    return least.reshape(count, rows).sum(axis=1, dtype=np.uint64) + np.arange(count, dtype=np.uint64)


def parity(own: np.ndarray) -> np.ndarray:
    """A bitmap of a set, of four to eight bits an element: for each bit whether an odd number of the elements has it.

    Two sets' bitmaps differ in no more bits than there are elements in one set only; halves laid over each other by
    exclusive or give the bitmap of half the size.
    """
    size = max(64, 1 << (4 * len(own)).bit_length())
    odd = np.bincount((own >> np.uint64(24) & np.uint64(size - 1)).astype(np.int64), minlength=size) & 1
    return np.packbits(odd.astype(np.uint8), bitorder="little").view("<u8")


def differing_bits(a: Column, b: Column) -> Column:
    """In how many bits two parity bitmaps differ, the larger one laid over to the size of the smaller (at most a quarter of it)."""
    half = lambda x: F.zip_with(F.slice(x, 1, F.size(x).bitwiseAND(F.lit(-2)) / 2), F.slice(x, (F.size(x) / 2 + 1).cast("int"), F.size(x)), lambda u, v: u.bitwiseXOR(v))
    fit = lambda x, y: F.when(F.size(x) == F.size(y), x).when(F.size(x) == 2 * F.size(y), half(x)).otherwise(half(half(x)))
    count = lambda x, y: F.aggregate(F.zip_with(x, y, lambda u, v: F.bit_count(u.bitwiseXOR(v))), F.lit(0), lambda t, n: t + n)
    return F.when(F.size(a) == F.size(b), count(a, b)).when(F.size(a) > F.size(b), count(fit(a, b), b)).otherwise(count(a, fit(b, a)))


def _sets(width: int, count: int, rows: int):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from xxhash import xxh64_intdigest

        def lists(some: list[np.ndarray]) -> pa.Array:
            ends = np.cumsum([0, *map(len, some)]).astype(np.int32)
            return pa.ListArray.from_arrays(ends, pa.array(np.concatenate([np.zeros(0, np.uint64), *some]).view(np.int64)))

        for batch in batches:
            fps, sigs, sets, bands, bits = [], [], [], [], []
            for text in batch.column(1).to_pylist():
                hashes = shingles(text, width)
                sets.append(own := np.unique(hashes))
                fps.append(majority(hashes))
                sigs.append(xxh64_intdigest(own.tobytes()))
                bands.append(min_bands(own, count, rows))
                bits.append(parity(own) if count else own[:0])
            found = [batch.column(0), batch.column(2), *(pa.array(np.array(x, "<u8").view(np.int64)) for x in (fps, sigs)), lists(sets), lists(bands), lists(bits)]
            yield pa.RecordBatch.from_arrays(found, names=["doc_id", "row", "fp", "sig", "parts", "bands", "bits"])

    return run


def near_copies(docs: DataFrame, threshold: int = 4, width: int = 5, least: float = 0.8, bands: int = 20, rows: int = 4) -> DataFrame:
    """doc_id, row, component_id and first: the smallest doc_id reachable over pairs of Jaccard similarity ``least`` or more.

    Sets of shingles of ``width`` words are compared exactly, for all pairs with fingerprints within ``threshold`` bits
    or with the least values of ``rows`` random orders in common, in one of ``bands`` sets of orders: a pair of
    similarity s is missed with probability (1 - s^rows)^bands, 0.00003 at 0.8. Of each band's group all are compared
    with one first; then only pairs not yet connected, so a large group of copies costs few comparisons; and of those
    only pairs leave the join whose bitmaps differ in few enough bits for the similarity asked for. Equal sets are
    one node (by a 64-bit hash of the set). Empty, blank and null texts have the empty set, which is like itself only.
    Repeated rows stay, and rows without an id count as larger than all ids. ``row`` is a hash of the text; ``first``
    marks the component's row of the smallest (doc_id, row). Very long texts are taken whole, an empty table gives an
    empty one, and other columns play no part.
    """
    text = text_of(docs).withColumn("row", row_hash())
    kind = "doc_id long, row long, fp long, sig long, parts array<long>, bands array<long>, bits array<long>"
    own = materialize(text.mapInArrow(_sets(width, bands, rows), kind).select("doc_id", "row", "fp", "sig", F.size("parts").alias("n"), "bands", "bits"))
    place = F.struct(F.col("doc_id").isNull().alias("no_id"), "doc_id", "row")
    nodes = materialize(own.groupBy("sig").agg(F.min(F.struct(place.alias("place"), "fp", "n", "bands", "bits")).alias("first")).select("sig", "first.*"))
    whole = materialize(nodes.groupBy("fp").agg(F.count("*").alias("sets")))
    close = materialize(links(whole.select("fp"), threshold).union(whole.where("sets > 1").select("fp", "fp")))
    met = nodes.select("sig", F.posexplode("bands").alias("band", "key"))
    heads = met.groupBy("key").agg(F.min("sig").alias("head"), F.count("*").alias("size")).where("size > 1").drop("size")
    met = materialize(met.join(heads, "key"))
    asked = met.select("sig").union(nodes.join(close.select(F.explode(F.array("x", "y")).alias("fp")).distinct(), "fp", "left_semi").select("sig")).distinct()
    asked = materialize(nodes.join(asked, "sig", "left_semi").select("place.doc_id", "place.row"))
    again = keep_rows(text, asked).mapInArrow(_sets(width, 0, rows), kind)
    sets = materialize(again.groupBy("sig").agg(F.first("parts").alias("parts")))

    def alike(pairs: DataFrame) -> DataFrame:
        both = pairs.join(sets.toDF("a", "p"), "a").join(sets.toDF("b", "q"), "b").withColumn("shared", F.size(F.array_intersect("p", "q")))
        return materialize(both.where(F.col("shared") >= least * (F.size("p") + F.size("q") - F.col("shared"))).select("a", "b"))

    first = alike(met.where("sig <> head").select(F.col("head").alias("a"), F.col("sig").alias("b")).distinct())
    roots = materialize(components(first).withColumnRenamed("node", "sig"))
    rooted = lambda df: df.join(roots, "sig", "left").withColumn("root", F.coalesce("root", "sig"))
    # pairs within this many elements of each other; a bitmap shows no more differing bits than that
    may_be = (F.col("root_a") != F.col("root_b")) & (F.least("n_a", "n_b") >= least * F.greatest("n_a", "n_b")) & (differing_bits(F.col("bits_a"), F.col("bits_b")) * (1 + least) <= (1 - least) * (F.col("n_a") + F.col("n_b")) + 1e-6)
    traits = nodes.select("sig", "fp", "n", "bands", "bits")
    sides = lambda df, keys: [df.select(*(F.col(k).alias(k if k == "key" else k + end) for k in keys)) for end in ("_a", "_b")]
    open_ = rooted(met.select("sig", "band", "key"))
    several = open_.groupBy("key").agg((F.min("root") != F.max("root")).alias("open")).where("open")
    left, right = sides(open_.join(several, "key", "left_semi").join(traits, "sig"), ("key", "sig", "band", "root", "n", "bands", "bits"))
    once = F.array_position(F.zip_with("bands_a", "bands_b", lambda x, y: x == y), True) == F.col("band_a") + 1
    banded = left.join(right, "key").where((F.col("sig_a") < F.col("sig_b")) & may_be & once)
    left, right = sides(rooted(traits), ("fp", "sig", "root", "n", "bits"))
    met_by_bits = close.join(left, close["x"] == left["fp_a"]).join(right, F.col("y") == right["fp_b"])
    printed = met_by_bits.where(((F.col("x") != F.col("y")) | (F.col("sig_a") < F.col("sig_b"))) & may_be)
    names = [F.least("sig_a", "sig_b").alias("a"), F.greatest("sig_a", "sig_b").alias("b")]
    second = alike(banded.select(*names).union(printed.select(*names)).distinct())
    placed = nodes.select("sig", "place").join(components(first.union(second)).withColumnRenamed("node", "sig"), "sig", "left").select("sig", "place", F.coalesce("root", "sig").alias("root"))
    lowest = placed.groupBy("root").agg(F.min("place").alias("lowest"))
    named = placed.join(lowest, "root").select("sig", "lowest")
    return own.select("doc_id", "row", "sig", place.alias("place")).join(named, "sig").select("doc_id", "row", F.col("lowest.doc_id").alias("component_id"), (F.col("place") == F.col("lowest")).alias("first"))


def first_copies(docs: DataFrame) -> DataFrame:
    """The rows of ``docs``, with all their columns, that are the first of their group of near copies.

    Of rows that repeat an id and its text one stays.
    """
    found = materialize(near_copies(docs).where("first").groupBy("doc_id", "row").agg(F.count("*").alias("n")))
    kept = keep_rows(docs, found)
    if found.where("n > 1").isEmpty():
        return kept
    hash_ = "_" * (1 + max(map(len, docs.columns))) + "row"  # no column of docs is called that
    return kept.withColumn(hash_, row_hash()).dropDuplicates(["doc_id", hash_]).drop(hash_)
