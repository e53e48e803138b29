"""Best-fit packing of tokenized documents into sequences by the sum-of-squares rule."""

from __future__ import annotations

import zlib
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import materialize, text_of
from .words import by_size, word_ids

PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


def pieces(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """Token-id pieces of every document (PIECES): its ids and ``end_id``, cut only where longer than ``capacity``.

    A longer document's first piece takes the remainder, so all later ones are full. A null or empty text is the end
    id alone; each row is a document, also where ids are null or repeat. Texts never leave the task that reads them.
    """

    def cut(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words, end = word_ids(tokenizer_path), np.array([end_id], "<u4")
        for batch in (part for whole in batches for part in by_size(whole)):
            out: list[tuple] = []
            for doc, body in zip(batch.column(0).to_pylist(), words.many(batch.column(1)), strict=True):
                ids = np.concatenate([body, end])
                n = len(ids)
                at, k = 0, 0
                while at < n:
                    size = (n - at - 1) % capacity + 1 if k == 0 else capacity
                    out.append((doc, k, at, size, zlib.crc32(ids[at : at + size])))
                    at, k = at + size, k + 1
            cols = list(zip(*out, strict=True)) or [[]] * 5
            yield pa.RecordBatch.from_arrays(
                [pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)],
                names=["doc_id", "piece", "start", "length", "ids_crc32"],
            )

    return text_of(docs).mapInArrow(cut, PIECES)


def sum_of_squares(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """Bin and offset of each item, in the given order.

    ``open[g]`` counts the bins with g left. An item of size s may go to a bin with gap g >= s, which changes the sum
    of squares by 2(open[g-s] - open[g]) + 2 (or 1 - 2 open[g] where it fills the bin), or to a new one. The place
    with the least sum is taken; the smaller gap wins ties.
    """
    count = np.zeros(capacity + 1, np.int64)  # count[0], of full bins, stays 0
    stacks: list[list[int]] = [[] for _ in range(capacity + 1)]
    bins = np.empty(len(lengths), np.int64)
    offsets = np.empty(len(lengths), np.int64)
    made = 0
    never = np.iinfo(np.int64).max
    for i, s in enumerate(lengths.tolist()):
        have = count[s:capacity]  # gaps s .. capacity-1
        change = np.where(have > 0, 2 * (count[: capacity - s] - have) + 2, never)
        if len(change) and have[0]:
            change[0] = 1 - 2 * have[0]
        fresh = 2 * count[capacity - s] + 1 if s < capacity else 0
        at = int(change.argmin()) if len(change) else 0
        if len(change) and change[at] <= fresh:
            gap = s + at
            b = stacks[gap].pop()
            count[gap] -= 1
        else:
            gap, b = capacity, made
            made += 1
        bins[i], offsets[i] = b, capacity - gap
        if gap > s:
            stacks[gap - s].append(b)
            count[gap - s] += 1
    return bins, offsets


def pack(items: DataFrame, capacity: int = 2048, group_size: int = 32768) -> DataFrame:
    """``items`` (PIECES) with sequence_id and offset.

    Items are dealt by a hash of their places in the table to groups of about ``group_size``, whatever the number of items, and
    each group is packed by itself, longest first: a group's memory is bounded, and what a group leaves open at its
    end is a few sequences in thousands. Items that repeat, with one id or none, are items each. An empty table gives
    an empty one. ``items`` must be a stored table: its rows are numbered as they are read.
    """
    n = items.count()
    groups = max(1, -(-n // group_size))

    def one(key: tuple, table: pa.Table) -> pa.Table:
        length = table.column("length").to_numpy()
        order = np.lexsort((table.column("piece").to_numpy(), table.column("doc_id").fill_null(-(2**63)).to_numpy(), -length))
        bins, offsets = sum_of_squares(length[order], capacity)
        got = table.take(pa.array(order)).drop_columns(["grp"])
        got = got.append_column("sequence_id", pa.array(bins + (int(key[0].as_py()) << 32)))
        return got.append_column("offset", pa.array(offsets))

    dealt = items.withColumn("grp", F.pmod(F.xxhash64("doc_id", "piece", F.monotonically_increasing_id()), F.lit(groups)))
    return dealt.groupBy("grp").applyInArrow(one, f"{PIECES}, sequence_id long, offset long")


def pack_documents(docs: DataFrame, tokenizer_path: str, capacity: int = 2048, end_id: int = 0) -> DataFrame:
    """Sequences of at most ``capacity`` ids out of whole documents; one row per piece (see ``pieces`` and ``pack``)."""
    return pack(materialize(pieces(docs, tokenizer_path, capacity, end_id)), capacity)
