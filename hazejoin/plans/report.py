"""Counts a join's stages, in the plan, and the times of its steps."""

from __future__ import annotations

import time
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.tables import materialize
from ..operators.verify import verify_pairs
from .config import JoinConfig
from .join import cascade, count_length_pairs, freq_filter, length_pairs, pruned, segment_pairs, with_positions
from ..operators.cdf import cdf_bounds, cdf_decision

REPORT = "stage string, pairs long"


def _named(rows: list[tuple[str, DataFrame]]) -> DataFrame:
    out = None
    for name, df in rows:
        row = df.select(F.lit(name).alias("stage"), F.col("pairs").cast("long").alias("pairs"))
        out = row if out is None else out.union(row)
    return out


def stage_counts(strings: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(stage, pairs) of a self join. Stages that others build on are stored once; each table is counted in one pass, nothing is collected.

    ``false_positives`` are the pairs that were verified but aren't similar.
    """
    stages = cascade(strings, strings, cfg, True, keep=materialize)
    several = lambda df, **tests: df.agg(*(F.count(F.when(t, 1)).alias(n) for n, t in tests.items())).select(F.explode(F.array(*(F.struct(F.lit(n).alias("stage"), F.col(n).alias("pairs")) for n in tests))).alias("s")).select("s.*")
    parts = [_named([("length", count_length_pairs(strings, strings, cfg.k, True))])]
    if stages.evaluated is not None:
        few = F.col("matched") < F.col("m") - cfg.k
        parts.append(several(stages.evaluated, evaluated=F.lit(True), rejected_by_count=few, rejected_by_bound=~few & (F.col("ub") <= cfg.tau - 1e-9)))
    parts.append(several(stages.candidates, candidates=F.lit(True)))
    if stages.after_freq is not None:
        parts.append(several(stages.after_freq, after_frequency=F.lit(True)))
    result = materialize(stages.result.select("rid", "sid", "decided_by"))
    parts.append(several(result, output=F.lit(True)))
    if stages.decided is not None:
        parts.append(several(stages.decided, **{f"cdf_{x}": F.col("decision") == x for x in ("accept", "reject", "verify")}))
        verified = stages.decided.where("decision = 'verify'").select("rid", "sid")
        parts.append(several(verified.join(result, ["rid", "sid"], "left_anti"), false_positives=F.lit(True)))
    return reduce(DataFrame.union, parts)


def accepted_share(counts: DataFrame) -> DataFrame:
    """(verified, similar, share) out of ``stage_counts``: how many of the verified pairs are similar."""
    of = lambda stage: F.sum(F.when(F.col("stage") == stage, F.col("pairs")))
    both = counts.agg(of("cdf_verify").alias("verified"), (of("cdf_verify") - of("false_positives")).alias("similar"))
    return both.withColumn("share", F.when(F.col("verified") > 0, F.col("similar") / F.col("verified")))


def step_times(strings: DataFrame, cfg: JoinConfig) -> dict[str, float]:
    """Seconds of each step of a self join by itself, its input stored: index and probe, frequencies, distribution bounds, verification."""
    out, kept = {}, {}
    began = time.time()

    def keep(df: DataFrame) -> DataFrame:
        nonlocal began
        began = time.time()
        stored = materialize(df)
        name = "segments" if "ub" in df.columns else "distribution" if "decision" in df.columns else "frequency"
        out[name] = time.time() - began
        kept[name] = stored
        return stored

    stages = cascade(strings, strings, cfg, True, keep=keep)
    out["verification"] = timed(lambda: stages.result)
    out["filters"] = sum(v for k, v in out.items() if k != "verification")
    return out


def precision_recall(found: DataFrame, truth: DataFrame) -> DataFrame:
    """(found, right, missed, precision, recall) of pairs (rid, sid) against all similar ones; shares of nothing are 1."""
    both = found.select("rid", "sid", F.lit(1).alias("f")).join(truth.select("rid", "sid", F.lit(1).alias("t")), ["rid", "sid"], "full")
    sums = both.agg(F.count("f").alias("found"), F.count(F.when(F.col("f").isNotNull() & F.col("t").isNotNull(), 1)).alias("right"), F.count(F.when(F.col("f").isNull(), 1)).alias("missed"))
    part = lambda a, b: F.when(b > 0, a / b).otherwise(F.lit(1.0))
    return sums.select("found", "right", "missed", part(F.col("right"), F.col("found")).alias("precision"), part(F.col("right"), F.col("right") + F.col("missed")).alias("recall"))


def bound_slack(strings: DataFrame, k: int, cdf_lower: str = "tight") -> DataFrame:
    """(below, above): mean distance of the lower and the upper distribution bound from the probability, over all pairs in reach."""
    pairs = with_positions(length_pairs(strings, strings, k, True), strings, strings)
    tested = cdf_bounds(pairs, k, cdf_lower).select("rid", "sid", "lo", "hi")
    both = tested.join(verify_pairs(pairs, k), ["rid", "sid"])
    return both.agg(F.avg(F.col("prob") - F.col("lo")).alias("below"), F.avg(F.col("hi") - F.col("prob")).alias("above"))


def alone(strings: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(stage, pairs): what each filter by itself leaves of all pairs with lengths in reach."""
    pairs = length_pairs(strings, strings, cfg.k, True)
    rows = {
        "length": pairs,
        "qgram_count": pruned(segment_pairs(strings, strings, cfg, True), cfg.but(qgram_mode="count")),
        "qgram_bound": pruned(segment_pairs(strings, strings, cfg, True), cfg.but(qgram_mode="bound")),
        "frequency": freq_filter(pairs, strings, strings, cfg),
        "cdf_upper": cdf_bounds(with_positions(pairs, strings, strings), cfg.k, cfg.cdf_lower).where(cdf_decision(cfg.tau, "upper") != "reject"),
        "cdf_open": cdf_bounds(with_positions(pairs, strings, strings), cfg.k, cfg.cdf_lower).where(cdf_decision(cfg.tau) == "verify"),
    }
    out = None
    for name, df in rows.items():
        row = df.agg(F.count("*").alias("pairs")).select(F.lit(name).alias("stage"), "pairs")
        out = row if out is None else out.union(row)
    return out


def timed(what: Callable[[], DataFrame]) -> float:
    """Seconds to compute a DataFrame, its rows thrown away."""
    began = time.time()
    what().write.format("noop").mode("overwrite").save()
    return time.time() - began


def observed(df: DataFrame, name: str):
    """``df`` with its row count observed as it passes, and the observation."""
    from pyspark.sql import Observation

    seen = Observation(name)
    return df.observe(seen, F.count(F.lit(1)).alias("rows")), seen


def trie_nodes(pairs: DataFrame, k: int, max_worlds: float = 20000.0) -> DataFrame:
    """(verifier, nodes): trie nodes of S made for the same pairs by each verifier."""
    out = None
    for v in ("trie_full", "trie_lazy", "merged"):
        row = verify_pairs(pairs, k, v, max_worlds=max_worlds).agg(F.sum("nodes").cast("long").alias("nodes")).select(F.lit(v).alias("verifier"), "nodes")
        out = row if out is None else out.union(row)
    return out


def probe_sizes(spark: SparkSession, strings: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(n_unc, probes): mean number of instances that a string looks up, by its number of uncertain places."""
    from ..operators.qgram import probe_set

    per = probe_set(strings, cfg.k, cfg.q, cfg.window).groupBy("rid").agg(F.count("*").alias("n"))
    return per.join(strings.select(F.col("sid").alias("rid"), "n_unc"), "rid").groupBy("n_unc").agg(F.round(F.avg("n"), 6).alias("probes"))
