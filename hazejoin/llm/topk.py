"""Exact top-k by inner product with bounds from segment means and deviations, coarse to fine."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import materialize, partitions

LEVELS = (1, 4, 16)


def usable(vectors: DataFrame, scale: int = 1024) -> DataFrame:
    """vec_id and v = floor(scale * x) as longs; vectors that are null or hold null or non-finite components, or have no id, take no part."""
    x: Column = F.col("embedding")
    whole = x.isNotNull() & F.forall(x, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c.cast("double")) < F.lit(float("inf"))))
    return vectors.select(F.col("vec_id").cast("long").alias("vec_id"), "embedding").where(whole & F.col("vec_id").isNotNull()).select("vec_id", F.transform(x, lambda c: F.floor(c.cast("double") * scale).cast("long")).alias("v"))


def outline(x: np.ndarray, parts: int) -> np.ndarray:
    """Means and deviations of ``parts`` segments of each row, weighted so that squared distances between outlines are at most those between rows."""
    parts = max(1, min(parts, x.shape[1]))
    out = []
    for seg in np.array_split(x, parts, axis=1):
        w = np.sqrt(seg.shape[1])
        out += [w * seg.mean(axis=1), w * seg.std(axis=1)]
    return np.stack(out, axis=1)


def exact(q: np.ndarray, x: np.ndarray) -> np.ndarray:
    """Inner products of all rows as int64: through doubles where no sum can pass 2**53, else through integers of any size, held to a long."""
    most = max(1, int(np.abs(q).max(initial=0))) * max(1, int(np.abs(x).max(initial=0))) * max(1, q.shape[1])
    if most < 2**53:
        return (q.astype(float) @ x.astype(float).T).astype(np.int64)
    got = q.astype(object) @ x.astype(object).T
    return np.clip(got, -(2**63), 2**63 - 1).astype(np.int64)


def best(q: np.ndarray, q_ids: np.ndarray, x: np.ndarray, x_ids: np.ndarray, k: int, block: int = 2048) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(query id, candidate id, score) of each query's k best candidates but itself, ties to the smaller id.

    The inner product is half of |q|^2 + |x|^2 - d^2. For each block of candidates, a lower bound of d from one
    segment, then four, then sixteen, drops the pairs that can't reach the query's k-th best score so far; only what
    is left is computed exactly. Blocks run from long to short vectors, which have the larger products.
    """
    n = len(q)
    if not n or not len(x):
        return np.zeros(0, np.int64), np.zeros(0, np.int64), np.zeros(0, np.int64)
    qf, xf = q.astype(float), x.astype(float)
    q2, x2 = (qf**2).sum(axis=1), (xf**2).sum(axis=1)
    order = np.argsort(-x2, kind="stable")
    levels = [(outline(qf, s), outline(xf, s)) for s in LEVELS if s < x.shape[1]]
    held: list[tuple[np.ndarray, np.ndarray]] = [(np.zeros(0, np.int64), np.zeros(0, np.int64))] * n
    floor = np.full(n, -np.inf)
    for at in range(0, len(x), block):
        own = order[at : at + block]
        alive = np.ones((n, len(own)), bool)
        half = (q2[:, None] + x2[None, own]) / 2
        for qo, xo in levels:
            if not np.isfinite(floor).any():
                break
            rows, cols = np.flatnonzero(alive.any(axis=1)), np.flatnonzero(alive.any(axis=0))
            if not len(rows):
                break
            a, b = qo[rows], xo[own[cols]]
            gap = np.maximum((a**2).sum(axis=1)[:, None] + (b**2).sum(axis=1)[None] - 2 * a @ b.T, 0)
            most = half[np.ix_(rows, cols)] - gap / 2
            slack = 1e-9 * (1 + half[np.ix_(rows, cols)])
            alive[np.ix_(rows, cols)] &= most + slack >= floor[rows][:, None]
        rows, cols = np.flatnonzero(alive.any(axis=1)), np.flatnonzero(alive.any(axis=0))
        if not len(rows):
            continue
        scores = exact(q[rows], x[own[cols]])
        ids = x_ids[own[cols]]
        hit = alive[np.ix_(rows, cols)] & (scores >= floor[rows][:, None]) & (ids[None] != q_ids[rows][:, None])
        for r in np.flatnonzero(hit.any(axis=1)):
            i, c = rows[r], np.flatnonzero(hit[r])
            if len(c) > 4 * k:
                cut = np.partition(scores[r, c], len(c) - k)[len(c) - k]
                c = c[scores[r, c] >= cut]
            s, d = np.concatenate([held[i][0], scores[r, c]]), np.concatenate([held[i][1], ids[c]])
            o = np.lexsort((d, -s))[:k]
            held[i] = s[o], d[o]
            if len(o) == k:
                floor[i] = s[o[-1]]
    sizes = [len(s) for s, _ in held]
    return np.repeat(q_ids, sizes), np.concatenate([d for _, d in held]), np.concatenate([s for s, _ in held])


def top_k(vectors: DataFrame, every: int = 100, k: int = 10, query_block: int = 4096, slice_rows: int = 32768) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k highest inner products with all other rows, ties to the smaller vec_id.

    Queries are the rows with vec_id divisible by ``every``. Blocks of queries meet slices of candidates, both of
    bounded size, dealt by hashes of ids and places, so equal vectors and repeated ids spread evenly; each pair of blocks returns k rows a query at
    most. Only vectors of equal length are compared. Rows that repeat a vec_id are candidates each; as queries, one
    such row of the least vector is taken. An empty table gives an empty one.
    """
    rows = materialize(usable(vectors))
    spark = rows.sparkSession
    n = rows.count()
    asked = materialize(rows.where(F.col("vec_id") % every == 0).groupBy("vec_id").agg(F.min("v").alias("v")))
    blocks = max(1, -(-asked.count() // query_block))
    slices = max(1, -(-n // slice_rows), min(2 * spark.sparkContext.defaultParallelism, partitions(spark), n // 512))
    every_slice = F.explode(F.sequence(F.lit(0), F.lit(slices - 1)))
    every_block = F.explode(F.sequence(F.lit(0), F.lit(blocks - 1)))
    left = asked.withColumn("qb", F.pmod(F.xxhash64("vec_id", F.lit(1)), F.lit(blocks)).cast("int")).withColumn("cs", every_slice)
    spread = F.pmod(F.xxhash64("vec_id", F.monotonically_increasing_id()), F.lit(slices)).cast("int")  # rows may repeat an id
    right = rows.withColumn("cs", spread).withColumn("qb", every_block)

    def meet(queries: pa.Table, others: pa.Table) -> pa.Table:
        found = []
        by_size: list[dict[int, list[int]]] = [{}, {}]
        for side, table in enumerate((queries, others)):
            for i, size in enumerate(pa.compute.list_value_length(table.column("v")).to_pylist()):
                by_size[side].setdefault(size, []).append(i)
        for size, at in by_size[0].items():
            if size and size in by_size[1]:
                mats = []
                for table, own in ((queries, at), (others, by_size[1][size])):
                    kept = table.take(pa.array(own))
                    mats += [kept.column("v").combine_chunks().flatten().to_numpy().reshape(-1, size), kept.column("vec_id").to_numpy()]
                found.append(best(*mats, k))
        cols = [np.concatenate([np.zeros(0, np.int64), *(f[i] for f in found)]) for i in range(3)]
        return pa.table(dict(zip(("query_id", "vec_id", "score"), map(pa.array, cols), strict=True)))

    near = left.groupBy("qb", "cs").cogroup(right.groupBy("qb", "cs")).applyInArrow(meet, "query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id"))
    return near.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
