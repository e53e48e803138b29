"""A content-addressed store of token-id streams.

A rolling hash over a document's ids cuts them into chunks, so equal passages give equal chunks wherever they stand.
Each distinct chunk is stored once under its digest. Recipes, in ascending doc_id order, list each document's chunks.
Hash trees bind a recipe to its chunks, blocks of at most 4,096 recipes, ranges of blocks, and all ranges; a reader
checks every level, so a chunk, recipe, block or range that is damaged or lost ends the job.

Files under ``root``, parquet tables written and read by Spark:
chunks/ (digest, width, payload); recipes/ (spot, doc_id, at, n_tokens, digests, root), spot numbering a range's
recipes from its number times 2**33 and ``at`` counting the ids before it in its range; blocks/ (block, documents,
n_tokens, root); ranges/ (pid, blocks, documents, n_tokens, root); top/ (ranges, documents, n_tokens, root).
"""

from __future__ import annotations

import hashlib
import struct
import uuid
import zlib
from array import array
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import partitions, remove, shared_dir, text_of
from .words import by_size, word_ids

_LEAST, _MASK, _MOST = 64, 255, 1024  # ids: shortest chunk, mask of the rolling hash (mean about 256 more), longest
_WINDOW, _SECTION = 16, 1 << 15
_BLOCK_BITS, _RANGE_BITS = 12, 33
CHUNKS = "digest binary, width int, payload binary"
RECIPES = "spot long, doc_id long, at long, n_tokens long, digests array<binary>, root binary"
BLOCKS = "block long, documents long, n_tokens long, root binary"
RANGES = "pid long, blocks long, documents long, n_tokens long, root binary"
TOP = "ranges long, documents long, n_tokens long, root binary"


class DamagedStore(ValueError):
    """A store that lacks a file or whose parts don't match their digests."""


@lru_cache(maxsize=1)
def _gear() -> np.ndarray:
    return np.random.default_rng(20240229).integers(0, 2**63, 65536, dtype=np.uint64)


def marks(ids: np.ndarray) -> np.ndarray:
    """Places after which a chunk may end: where the hash of the last 16 ids has zero bits under the mask."""
    found = [np.zeros(0, np.int64)]
    for at in range(0, len(ids), _SECTION):  # a section's sums fit a core's cache
        lead = min(at, _WINDOW - 1)
        rolled = _gear()[ids[at - lead : at + _SECTION] & 0xFFFF]
        span = 1
        while span < _WINDOW:  # sums over 1, 2, 4, ... ids back, each id shifted by its distance
            rolled[span:] = rolled[span:] + (rolled[:-span] << np.uint64(span))
            span *= 2
        found.append(np.flatnonzero(((rolled[lead:] >> np.uint64(40)) & np.uint64(_MASK)) == 0) + at + 1)
    return np.concatenate(found)


def ends_between(marks: list[int], at: int, to: int) -> list[int]:
    """Ends of the chunks of the ids from ``at`` to ``to``, out of the marks there. Those within 64 ids play no part, nor do the ids before ``at``."""
    if to - at <= _LEAST:
        return [to]
    ends = []
    for mark in marks:
        while mark - at > _MOST:
            at += _MOST
            ends.append(at)
        if mark - at >= _LEAST:
            at = mark
            ends.append(at)
    while to - at > _MOST:
        at += _MOST
        ends.append(at)
    if at < to:
        ends.append(to)
    return ends


def cuts(ids: np.ndarray) -> list[int]:
    """Ends of the chunks of an id stream. Each cut depends on the last 16 ids, but for the least and most sizes."""
    return ends_between(marks(ids).tolist(), 0, len(ids))


def digest_of(payload: bytes, width: int) -> bytes:
    return hashlib.blake2b(payload, digest_size=16, salt=bytes([width])).digest()


def _hash(data: bytes) -> bytes:
    return hashlib.blake2b(data, digest_size=16).digest()


def merkle(leaves: list[bytes]) -> bytes:
    """Root of a binary hash tree over 16-byte digests, bound to their number; an odd last node moves up as it is."""
    level = leaves
    while len(level) > 1:
        level = [_hash(b"\1" + level[i] + level[i + 1]) if i + 1 < len(level) else level[i] for i in range(0, len(level), 2)]
    return _hash(struct.pack("<cq", b"\2", len(leaves)) + b"".join(level))


def _times(a: int, b: int) -> int:
    """a * b as polynomials modulo that of CRC-32, bits reflected."""
    product, bit = 0, 1 << 31
    while bit:
        if a & bit:
            product ^= b
        bit >>= 1
        b = (b >> 1) ^ 0xEDB88320 if b & 1 else b >> 1
    return product


@lru_cache(maxsize=4096)
def _shift(n: int) -> int:
    """x to the power 8n modulo the CRC-32 polynomial."""
    out, square = 1 << 31, 1 << 23
    while n:
        if n & 1:
            out = _times(out, square)
        square = _times(square, square)
        n >>= 1
    return out


@lru_cache(maxsize=4096)
def _shifter(n: int) -> list[array]:
    """For each byte of a CRC-32 what its values become when n bytes follow."""
    bits = [_times(_shift(n), 1 << i) for i in range(32)]
    out = []
    for byte in range(4):
        table = [0]
        for bit in bits[8 * byte : 8 * byte + 8]:
            table += [x ^ bit for x in table]
        out.append(array("I", table))
    return out


def crc_of_both(first: int, second: int, second_bytes: int) -> int:
    """CRC-32 of two strings in a row from those of each."""
    a, b, c, d = _shifter(second_bytes)
    return a[first & 255] ^ b[first >> 8 & 255] ^ c[first >> 16 & 255] ^ d[first >> 24] ^ second


def values(column: pa.Array) -> list:
    """Python values of a column of bytes, or of numbers without nulls; faster than one scalar each."""
    return column.to_numpy(zero_copy_only=False).tolist()


def in_order(lists: pa.Array, key: str, *fields: str) -> tuple[list[int], list[list]]:
    """Ends of the lists of structs, and the values of the fields over all of them, each list's in the order of ``key``."""
    flat = lists.flatten()
    sizes = np.asarray(pc.list_value_length(lists))
    order = np.lexsort((np.asarray(flat.field(key)), np.repeat(np.arange(len(sizes)), sizes)))
    return np.cumsum(sizes).tolist(), [values(flat.field(f).take(pa.array(order))) for f in fields]


def leaf(doc_id: int | None, at: int, n_tokens: int, root: bytes) -> bytes:
    """What a block's tree holds of a recipe: a digest of all of its fields."""
    return _hash(struct.pack("<?qqq", doc_id is None, doc_id or 0, at, n_tokens) + root)


def _encoded(tokenizer_path: str, end_id: int):
    """Rows of two kinds: a recipe a document, and the chunks that the task hasn't met before (a bounded memory of digests)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, end = word_ids(tokenizer_path), np.array([end_id], "<u4")
        seen: set[bytes] = set()
        src = TaskContext.get().partitionId() << _RANGE_BITS
        for batch in (part for whole in batches for part in by_size(whole)):
            fresh: dict[bytes, tuple[int, bytes]] = {}
            sizes, lists, roots = [], [], []
            bodies = words.many(batch.column(1))
            ids = np.concatenate([x for body in bodies for x in (body, end)])
            stops = np.cumsum([len(body) + 1 for body in bodies])
            most = np.maximum.reduceat(ids, np.append(0, stops[:-1])).tolist()
            raw = {2: ids.astype("<u2").tobytes(), 4: ids.tobytes() if max(most) > 65535 else b""}
            found = marks(ids)
            first, found = np.append(0, np.searchsorted(found, stops, "right")).tolist(), found.tolist()
            at = 0
            for i, stop in enumerate(stops.tolist()):
                width = 2 if most[i] < 65536 else 4
                sizes.append(stop - at)
                own = []
                for e in ends_between(found[first[i] : first[i + 1]], at, stop):
                    payload = raw[width][at * width : e * width]
                    digest = digest_of(payload, width)
                    own.append(digest)
                    if digest not in seen:
                        seen.add(digest)
                        fresh[digest] = (width, payload)
                    at = e
                lists.append(own)
                roots.append(merkle(own))
            docs, chunks = batch.num_rows, len(fresh)
            void = lambda kind, n: pa.nulls(n, kind)
            both = lambda kind, first, second: pa.concat_arrays([pa.array(first, kind) if first is not None else void(kind, docs), pa.array(second, kind) if second is not None else void(kind, chunks)])
            yield pa.RecordBatch.from_arrays(
                [
                    both(pa.int64(), np.arange(src, src + docs), None), both(pa.int64(), batch.column(0).to_pylist(), None), both(pa.int64(), sizes, None), both(pa.list_(pa.binary()), lists, None), both(pa.binary(), roots, None),
                    both(pa.binary(), None, list(fresh)), both(pa.int32(), None, [w for w, _ in fresh.values()]), both(pa.binary(), None, [p for _, p in fresh.values()]),
                ],
                names=["src", "doc_id", "n_tokens", "digests", "root", "digest", "width", "payload"],
            )
            src += docs
            if len(seen) > 200_000:
                seen.clear()

    return run


def _numbered(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Recipes of one range in order, with their number and the ids before them."""
    spot, at = TaskContext.get().partitionId() << _RANGE_BITS, 0
    for batch in batches:
        sizes = batch.column(1).to_numpy()
        ends = at + np.cumsum(sizes)
        yield pa.RecordBatch.from_arrays([pa.array(np.arange(spot, spot + len(sizes))), batch.column(0), pa.array(ends - sizes), *batch.columns[1:]], names=["spot", "doc_id", "at", "n_tokens", "digests", "root"])
        spot, at = spot + len(sizes), int(ends[-1]) if len(ends) else at


def _rooted(names: list[str]):
    """The last column, a list of structs (key, leaf), becomes the root of the leaves' tree in the order of their keys."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ends, (leaves,) = in_order(batch.column(batch.num_columns - 1), "key", "leaf")
            roots = [merkle(leaves[a:b]) for a, b in zip([0, *ends], ends, strict=False)]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(roots, pa.binary())], names=names)

    return run


def _leaves(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        found = [leaf(*x) for x in zip(*(batch.column(i).to_pylist() for i in range(1, 5)), strict=True)]
        yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(3), pa.array(found, pa.binary())], names=["spot", "n_tokens", "leaf"])


def _blocks(recipes: DataFrame) -> DataFrame:
    """BLOCKS out of recipes: lists of at most 4,096 leaves."""
    leaves = recipes.select("spot", "doc_id", "at", "n_tokens", "root").mapInArrow(_leaves, "spot long, n_tokens long, leaf binary")
    by = leaves.groupBy(F.shiftright("spot", _BLOCK_BITS).alias("block"))
    packed = by.agg(F.count("*").alias("documents"), F.sum("n_tokens").alias("n_tokens"), F.collect_list(F.struct(F.col("spot").alias("key"), "leaf")).alias("own"))
    return packed.mapInArrow(_rooted(["block", "documents", "n_tokens", "root"]), BLOCKS)


def _ranges(blocks: DataFrame) -> DataFrame:
    """RANGES out of BLOCKS: a list has a range's recipes / 4,096 entries."""
    by = blocks.groupBy(F.shiftright("block", _RANGE_BITS - _BLOCK_BITS).alias("pid"))
    packed = by.agg(F.count("*").alias("blocks"), F.sum("documents").alias("documents"), F.sum("n_tokens").alias("n_tokens"), F.collect_list(F.struct(F.col("block").alias("key"), F.col("root").alias("leaf"))).alias("own"))
    return packed.mapInArrow(_rooted(["pid", "blocks", "documents", "n_tokens", "root"]), RANGES)


def _top(ranges: DataFrame) -> DataFrame:
    """TOP out of RANGES, of which there are as many as shuffle partitions."""
    none = F.lit(0).cast("long")
    packed = ranges.agg(F.count("*").alias("ranges"), F.coalesce(F.sum("documents"), none).alias("documents"), F.coalesce(F.sum("n_tokens"), none).alias("n_tokens"), F.collect_list(F.struct(F.col("pid").alias("key"), F.col("root").alias("leaf"))).alias("own"))
    return packed.mapInArrow(_rooted(["ranges", "documents", "n_tokens", "root"]), TOP)


def _table(spark: SparkSession, root: str, name: str, schema: str) -> DataFrame:
    return spark.read.schema(schema).parquet(f"{root}/{name}")


def write_store(docs: DataFrame, tokenizer_path: str, end_id: int, root: str) -> None:
    """Encode every document (ids and ``end_id``; null and empty texts: the end id alone) and write the store under ``root``.

    Every input row is a document of its own: rows that repeat a doc_id keep their own recipes, in the order of the
    input; a null doc_id comes first. Other columns of ``docs`` play no part. An empty table gives an empty store.
    Texts of any length are cut into chunks of at most 1,024 ids; about 8 MB of text are held at a time.
    """
    spark = docs.sparkSession
    kinds = "src long, doc_id long, n_tokens long, digests array<binary>, root binary, digest binary, width int, payload binary"
    staged = f"{root}/staged"
    text_of(docs).mapInArrow(_encoded(tokenizer_path, end_id), kinds).write.option("compression", "zstd").parquet(staged)
    rows = spark.read.schema(kinds).parquet(staged)
    first = F.row_number().over(Window.partitionBy("digest").orderBy("width"))  # equal digests are equal chunks
    chunks = rows.where("digest is not null").select("digest", "width", "payload").withColumn("_nth", first).where("_nth = 1").drop("_nth")
    chunks.write.option("compression", "zstd").parquet(f"{root}/chunks")
    ranged = rows.where("src is not null").select("doc_id", "src", "n_tokens", "digests", "root").repartitionByRange(partitions(spark), "doc_id", "src").sortWithinPartitions("doc_id", "src")
    ranged.drop("src").mapInArrow(_numbered, RECIPES).write.option("compression", "zstd").parquet(f"{root}/recipes")
    _blocks(_table(spark, root, "recipes", RECIPES)).write.parquet(f"{root}/blocks")
    _ranges(_table(spark, root, "blocks", BLOCKS)).write.parquet(f"{root}/ranges")
    _top(_table(spark, root, "ranges", RANGES)).write.parquet(f"{root}/top")
    remove(spark, staged)


def verify(spark: SparkSession, root: str) -> None:
    """Check the trees over recipes, blocks and ranges; DamagedStore says what doesn't match. (Readers check recipes and chunks.)"""

    def same(made: DataFrame, stored: DataFrame, key: str, what: str) -> None:
        names = [c for c in stored.columns if c != key]
        both = made.select(key, F.struct(*names).alias("made")).join(stored.select(key, F.struct(*names).alias("stored")), key, "full")
        wrong = both.where(~F.col("made").eqNullSafe(F.col("stored"))).select(key).limit(3).collect()
        if wrong:
            raise DamagedStore(f"{what} lost or damaged: {[r[key] for r in wrong]}")

    recipes, blocks, ranges, top = (_table(spark, root, n, s) for n, s in (("recipes", RECIPES), ("blocks", BLOCKS), ("ranges", RANGES), ("top", TOP)))
    same(_top(ranges).withColumn("one", F.lit(1)), top.withColumn("one", F.lit(1)), "one", "the store's top or one of its ranges")
    same(_ranges(blocks), ranges, "pid", "blocks of ranges")
    same(_blocks(recipes), blocks, "block", "recipes of blocks")


def _uses(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(digest, refs) out of (spot, digests, root): where chunks are used; one row a digest and slice of recipes."""
    for batch in (part.slice(at, 2000) for part in batches for at in range(0, part.num_rows, 2000)):
        lists = batch.column(1)
        sizes = np.asarray(pc.fill_null(pc.list_value_length(lists), 0))
        stops = np.cumsum(sizes)
        flat = lists.flatten()
        own = values(flat)
        spots = np.asarray(batch.column(0))
        for spot, at, to, root in zip(spots.tolist(), (stops - sizes).tolist(), stops.tolist(), values(batch.column(2)), strict=True):
            if merkle(own[at:to]) != root:
                raise DamagedStore(f"recipe {spot} doesn't match its root")
        coded = flat.dictionary_encode()
        codes = np.asarray(coded.indices)
        order = np.argsort(codes, kind="stable")
        ends = np.append(0, np.cumsum(np.bincount(codes, minlength=len(coded.dictionary)))).astype(np.int32)
        seq = np.arange(len(codes)) - np.repeat(stops - sizes, sizes)
        refs = pa.StructArray.from_arrays([pa.array(np.repeat(spots, sizes)[order]), pa.array(seq[order].astype(np.int32))], names=["spot", "seq"])
        yield pa.RecordBatch.from_arrays([coded.dictionary, pa.ListArray.from_arrays(ends, refs)], names=["digest", "refs"])


def _checked(payloads: bool):
    """(digest, n, and crc or payload) of stored chunks whose payload has their digest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            sizes, out = [], []
            raw, widths = batch.column(2), values(pc.fill_null(batch.column(1), 0))
            bounds = np.append(0, np.cumsum(np.asarray(pc.fill_null(pc.binary_length(raw), 0)), dtype=np.int64)).tolist()
            flat = b"".join(values(pc.fill_null(raw, b"")))
            # ids of the most usual width at once, the others (whose bytes lie askew) one by one
            wide = np.frombuffer(flat[: len(flat) & ~1], "<u2").astype("<u4").tobytes() if not any(x & 1 for x in bounds) else b""
            for digest, width, valid, at, to in zip(values(batch.column(0)), widths, raw.is_valid().to_pylist(), bounds, bounds[1:], strict=False):
                if not valid or digest_of(flat[at:to], width) != digest:
                    raise DamagedStore(f"chunk {digest.hex()} is damaged")
                ids = wide[2 * at : 2 * to] if width == 2 and wide else np.frombuffer(flat[at:to], f"<u{width}").astype("<u4").tobytes()
                sizes.append(len(ids) // 4)
                out.append(ids if payloads else zlib.crc32(ids))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sizes, pa.int64()), pa.array(out, pa.binary() if payloads else pa.int64())], names=["digest", "n", "part"])

    return run


def _parts(spark: SparkSession, root: str, payloads: bool) -> DataFrame:
    """(spot, parts): each recipe's chunks (seq, n, part), in no order; a chunk that isn't there ends the job."""
    kind = "binary" if payloads else "long"
    chunks = _table(spark, root, "chunks", CHUNKS).mapInArrow(_checked(payloads), f"digest binary, n long, part {kind}")
    uses = _table(spark, root, "recipes", RECIPES).select("spot", "digests", "root").mapInArrow(_uses, "digest binary, refs array<struct<spot:long,seq:int>>")
    met = uses.join(chunks, "digest", "left")
    there = F.when(F.col("n").isNotNull(), F.col("n")).otherwise(F.raise_error(F.concat(F.lit("DamagedStore: lost chunk "), F.hex("digest"))).cast("long"))
    each = met.select(F.explode("refs").alias("r"), there.alias("n"), "part").select("r.spot", "r.seq", "n", "part")
    return each.groupBy("spot").agg(F.collect_list(F.struct("seq", "n", "part")).alias("parts"))


def _placed(spark: SparkSession, root: str) -> DataFrame:
    """(spot, doc_id, start, n_tokens): a recipe's place follows from the ids of the ranges before its own."""
    ranges = _table(spark, root, "ranges", RANGES)  # as many as shuffle partitions
    before = Window.partitionBy(F.lit(0)).orderBy("pid").rowsBetween(Window.unboundedPreceding, -1)
    base = ranges.select("pid", F.coalesce(F.sum("n_tokens").over(before), F.lit(0)).alias("base"))
    recipes = _table(spark, root, "recipes", RECIPES).select("spot", "doc_id", "at", "n_tokens", F.shiftright("spot", _RANGE_BITS).alias("pid"))
    return recipes.join(F.broadcast(base), "pid").select("spot", "doc_id", (F.col("base") + F.col("at")).alias("start"), "n_tokens")


def _whole(placed: DataFrame, made: DataFrame, *columns: str) -> DataFrame:
    n = F.when(F.col("got") == F.col("n_tokens"), F.col("got")).otherwise(F.raise_error(F.lit("DamagedStore: a document's chunks don't add up to its ids")).cast("long"))
    return placed.join(made, "spot", "left").select("doc_id", "start", n.alias("n_tokens"), *columns)


def read_store(spark: SparkSession, root: str) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, put together from the files, all of which are checked.

    Each stored chunk is hashed again and its checksum taken from its ids; a document's checksum is that of its chunks
    combined, so payloads don't move. ``read_ids`` gives the ids themselves. DamagedStore, here or in the job, where
    anything is lost or damaged.
    """
    verify(spark, root)

    def together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ends, (sizes, parts) = in_order(batch.column(1), "seq", "n", "part")
            totals, crcs = [], []
            for a, b in zip([0, *ends], ends, strict=False):
                crc = parts[a]
                for i in range(a + 1, b):
                    crc = crc_of_both(crc, parts[i], 4 * sizes[i])
                totals.append(sum(sizes[a:b]))
                crcs.append(crc)
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(totals, pa.int64()), pa.array(crcs, pa.int64())], names=["spot", "got", "ids_crc32"])

    return _whole(_placed(spark, root), _parts(spark, root, False).mapInArrow(together, "spot long, got long, ids_crc32 long"), "ids_crc32")


def read_ids(spark: SparkSession, root: str) -> DataFrame:
    """doc_id, start, n_tokens and ids (array<int>) of every document, checked as ``read_store`` checks them."""
    verify(spark, root)

    def together(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ends, (parts,) = in_order(batch.column(1), "seq", "part")
            found = [np.frombuffer(b"".join(parts[a:b]), "<i4") for a, b in zip([0, *ends], ends, strict=False)]
            ends = np.cumsum([0, *map(len, found)]).astype(np.int32)
            ids = pa.ListArray.from_arrays(ends, pa.array(np.concatenate([np.zeros(0, np.int32), *found])))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([len(x) for x in found], pa.int64()), ids], names=["spot", "got", "ids"])

    return _whole(_placed(spark, root), _parts(spark, root, True).mapInArrow(together, "spot long, got long, ids array<int>"), "ids")


def store_and_read(docs: DataFrame, tokenizer_path: str, end_id: int = 1) -> DataFrame:
    """Write the store in the shared folder and read all documents back."""
    root = f"{shared_dir(docs.sparkSession)}/ids-{uuid.uuid4().hex}"
    write_store(docs, tokenizer_path, end_id, root)
    return read_store(docs.sparkSession, root)
