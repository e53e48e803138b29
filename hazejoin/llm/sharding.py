"""Rendezvous hashing of stable record keys over weighted shards."""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import ordered, running


def rendezvous(key: Column, weights: Sequence[float]) -> Column:
    """The shard of ``key``: shard j draws u in (0, 1) from the digest of (key, j) and scores -weight / ln u; the highest score wins.

    A shard's draw depends on the key and its own number only, so adding one moves into it just the keys that it wins,
    and a shard's share follows its weight. A null key is hashed as the string 'null'. Ties go to the higher number.
    """
    word = F.coalesce(key.cast("string"), F.lit("null"))
    draws = []
    for j, weight in enumerate(weights):
        if not weight > 0:
            raise ValueError("weights must be positive")
        # 13 hex digits are 52 bits: exact in a double
        u = (F.conv(F.substring(F.md5(F.concat(word, F.lit(f":{j}"))), 1, 13), 16, 10).cast("long") + F.lit(0.5)) / F.lit(float(2**52))
        draws.append(F.struct((F.lit(-float(weight)) / F.log(u)).alias("score"), F.lit(j).alias("shard")))
    return F.array_max(F.array(*draws))["shard"]


def shard(docs: DataFrame, n: int = 16, weights: Sequence[float] | None = None) -> DataFrame:
    """doc_id, size, text_crc32, law, shard, slot and grown_shard (the shard among n + 1, the new one of weight 1).

    ``size`` is the text's UTF-8 bytes plus 1 (null: 1), ``text_crc32`` that of the text (null: of nothing). Slots are
    gapless within a shard, by doc_id (then size and crc, where ids repeat); they come from counts per range of ids,
    so no task holds a shard. Rows without an id are placed by one key of their own, before all others in a shard. Only
    ids, sizes and checksums are moved, never texts. An empty table gives an empty one; other columns play no part.
    """
    weights = [1.0] * n if weights is None else list(weights)
    raw = F.coalesce(F.col("text"), F.lit("")).cast("binary")
    slim = docs.select(
        F.col("doc_id").cast("long").alias("doc_id"),
        (F.octet_length(raw) + F.lit(1)).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
    )
    slim = slim.withColumns({"law": F.lit("key"), "shard": rendezvous(F.col("doc_id"), weights), "grown_shard": rendezvous(F.col("doc_id"), [*weights, 1.0]), "one": F.lit(1)})
    ranked = running(ordered(slim, ["doc_id", "size", "text_crc32"]), ["doc_id", "size", "text_crc32"], "one", "slot", by=["shard"])
    return ranked.select("doc_id", "size", "text_crc32", "law", "shard", "slot", "grown_shard")
