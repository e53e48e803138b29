"""The experiments' sweeps, on any collection. Each returns rows (parameters, counts); timings are bench.py's business."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import ustring as us
from ..operators.collections import as_collection
from ..operators.qgram import build_index, index_footprint
from ..operators.tables import materialize
from ..sources.datagen import uncertainize
from .baselines import eed_join, overlapping_index
from .config import CONFIGURATIONS, JoinConfig
from .join import cascade, count_length_pairs, length_pairs, segment_pairs, similarity_self_join, with_positions
from .report import alone, stage_counts, trie_nodes


def _stack(rows: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, rows)


def _count(df: DataFrame, **marks) -> DataFrame:
    return df.agg(F.count("*").cast("long").alias("pairs")).select(*(F.lit(v).alias(k) for k, v in marks.items()), "pairs")


def filter_effect(u: DataFrame, cfg: JoinConfig) -> DataFrame:
    """What each filter alone leaves."""
    return alone(u, cfg)


def size_sweep(u: DataFrame, cfg: JoinConfig, sizes: list[int]) -> DataFrame:
    """(n, pairs): similar pairs among the first n strings.

    A size's join runs before the next one is planned, so that the driver holds one plan at a time.
    """
    return _stack([materialize(_count(similarity_self_join(u.where(F.col("sid") <= n), cfg), n=n)) for n in sizes])


def theta_sweep(base: DataFrame, cfg: JoinConfig, thetas: list[float], gamma: int) -> DataFrame:
    """(theta, pairs)."""
    return _stack([_count(similarity_self_join(uncertainize(base, t, gamma), cfg), theta=t) for t in thetas])


def tau_sweep(u: DataFrame, cfg: JoinConfig, taus: list[float]) -> DataFrame:
    """(tau, pairs)."""
    return _stack([_count(similarity_self_join(u, cfg.but(tau=t)), tau=t) for t in taus])


def tau_decisions(u: DataFrame, cfg: JoinConfig, taus: list[float]) -> DataFrame:
    """(tau, stage, pairs): how many pairs each step rejects or accepts."""
    return _stack([stage_counts(u, cfg.but(tau=t)).withColumn("tau", F.lit(t)) for t in taus])


def k_sweep(u: DataFrame, cfg: JoinConfig, ks: list[int]) -> DataFrame:
    """(k, pairs)."""
    return _stack([_count(similarity_self_join(u, cfg.but(k=k)), k=k) for k in ks])


def q_sweep(u: DataFrame, cfg: JoinConfig, qs: list[int]) -> DataFrame:
    """(q, entries, bytes, peak): index size over all lengths and the largest window of lengths that a join holds."""
    rows = []
    for q in qs:
        foot = index_footprint(build_index(u.where(F.col("len") >= cfg.k + 1), cfg.k, q), cfg.k)
        rows.append(foot.agg(F.sum("entries").cast("long").alias("entries"), F.sum("bytes").cast("long").alias("bytes"), F.max("window_bytes").cast("long").alias("peak")).withColumn("q", F.lit(q)))
    return _stack(rows)


def evaluated_share(u: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(evaluated, length_pairs): pairs that share a list of the index, of all pairs with lengths in reach."""
    met = segment_pairs(u, u, cfg, True).agg(F.count("*").cast("long").alias("evaluated"))
    return met.crossJoin(count_length_pairs(u, u, cfg.k, True).withColumnRenamed("pairs", "length_pairs"))  # one row each


def verifier_nodes(u: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(verifier, nodes) over the pairs that the cascade leaves to verification."""
    return trie_nodes(with_positions(cascade(u, u, cfg.but(use_cdf=False, use_freq=False), True).candidates, u, u), cfg.k, cfg.max_worlds)


def length_sweep(u: DataFrame, cfg: JoinConfig, times: list[int], max_unc: int = 8) -> DataFrame:
    """(times, pairs): strings set after themselves so many times, at most ``max_unc`` uncertain places left."""
    rows = []
    for t in times:
        long = as_collection(u.select("sid", us.self_append(F.col("pos"), t, max_unc).alias("pos")))
        rows.append(_count(similarity_self_join(long, cfg), times=t))
    return _stack(rows)


def eed_comparison(u: DataFrame, cfg: JoinConfig, d: float) -> DataFrame:
    """(measure, value): index entries of both methods' indexes, and pairs by both meanings of similar."""
    ours = build_index(u, cfg.k, cfg.q).agg(F.count("*").alias("value"))
    rival = overlapping_index(u, cfg.q).agg(F.count("*").alias("value"))
    pairs = similarity_self_join(u, cfg).agg(F.count("*").alias("value"))
    eed = eed_join(u, u, d).agg(F.count("*").alias("value"))
    named = {"index_entries": ours, "overlapping_entries": rival, "similar_pairs": pairs, "eed_pairs": eed}
    return _stack([df.select(F.lit(name).alias("measure"), F.col("value").cast("long").alias("value")) for name, df in named.items()])


def index_ratio(u: DataFrame, k: int, q: int) -> DataFrame:
    """(data_bytes, index_bytes, rival_bytes): a letter is a byte, a probability 8; index entries have 12 bytes beside their instance, the rival's 16, for its place."""
    data = u.agg(F.sum(F.aggregate("pos", F.lit(0), lambda t, alts: t + F.when(F.size(alts) > 1, 9 * F.size(alts)).otherwise(1))).cast("long").alias("data_bytes"))
    ours = build_index(u.where(F.col("len") >= k + 1), k, q).agg(F.sum(F.octet_length("w") + 12).cast("long").alias("index_bytes"))
    rival = overlapping_index(u, q).agg(F.sum(F.octet_length("w") + 16).cast("long").alias("rival_bytes"))
    return data.crossJoin(ours).crossJoin(rival)  # one row each


def configurations_agree(u: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(configuration, pairs, differ): each configuration's number of pairs, and how many it doesn't share with the full one."""
    full = similarity_self_join(u, cfg).select("rid", "sid")
    rows = []
    for name, changes in CONFIGURATIONS.items():
        own = similarity_self_join(u, cfg.but(**changes)).select("rid", "sid")
        differ = own.exceptAll(full).union(full.exceptAll(own)).agg(F.count("*").alias("differ"))
        rows.append(own.agg(F.count("*").alias("pairs")).crossJoin(differ).select(F.lit(name).alias("configuration"), "pairs", "differ"))
    return _stack(rows)


def all_pairs(u: DataFrame, k: int) -> DataFrame:
    return with_positions(length_pairs(u, u, k, True), u, u)
