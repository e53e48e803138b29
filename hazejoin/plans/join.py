"""The cascade: segment index, frequency bounds, distribution bounds, exact verification."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import frequency as fr
from ..operators import qgram
from ..operators.cdf import cdf_bounds, cdf_decision
from ..operators.collections import largest_segment
from ..operators.verify import verify_pairs
from .config import JoinConfig
from .deterministic import SALTS

EPS = 1e-9


@dataclass
class Stages:
    """The cascade's intermediate pairs, each a lazy DataFrame (None where the step is off)."""

    evaluated: DataFrame | None = None  # pairs that share a list of the index, with m, matched, ub
    candidates: DataFrame | None = None  # after the segment filter
    after_freq: DataFrame | None = None
    decided: DataFrame | None = None  # with lo, hi, decision
    result: DataFrame | None = None


def length_pairs(r: DataFrame, s: DataFrame, k: int, self_join: bool, few: str = "sid") -> DataFrame:
    """(rid, sid) of all pairs with lengths within k, by an equi-join on the exploded length band.

    A self join has each unordered pair once, the shorter and then earlier string as s. As there are few lengths, one
    side is dealt into parts and the other, which ``few`` names by its id, stands in each of them; neither is collected.
    """
    top = F.col("len") if self_join else F.col("len") + k
    left = r.select(F.col("sid").alias("rid"), F.col("len").alias("r_len"), F.explode(F.sequence(F.greatest(F.col("len") - k, F.lit(0)), top)).alias("l"))
    right = s.select("sid", F.col("len").alias("l"))
    every, part = F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))), lambda c: F.pmod(c, F.lit(SALTS)).cast("int")
    left = left.withColumn("salt", every if few == "rid" else part("rid"))
    met = left.hint("merge").join(right.withColumn("salt", every if few == "sid" else part("sid")), ["l", "salt"])
    return (met.where("l < r_len or (l = r_len and sid < rid)") if self_join else met).select("rid", "sid")


def count_length_pairs(r: DataFrame, s: DataFrame, k: int, self_join: bool) -> DataFrame:
    """One row, ``pairs``: how many pairs have lengths within k, from counts per length alone."""
    a = r.groupBy("len").agg(F.count("*").alias("n"))
    c = s.groupBy(F.col("len").alias("l")).agg(F.count("*").alias("m"))
    reach = a.select("len", "n", F.explode(F.sequence(F.greatest(F.col("len") - k, F.lit(0)), F.col("len") + (0 if self_join else k))).alias("l"))
    met = reach.join(c, "l")
    each = F.when((F.col("l") == F.col("len")) & F.lit(self_join), F.col("n") * (F.col("n") - 1) / 2).otherwise(F.col("n") * F.col("m"))
    return met.agg(F.coalesce(F.sum(each), F.lit(0)).cast("long").alias("pairs"))


def _split(x: DataFrame, cfg: JoinConfig) -> tuple[DataFrame, DataFrame]:
    """Strings that the index takes, and those too short or with too many instances a segment."""
    loaded = largest_segment(x, cfg.k, cfg.q)
    easy = (F.col("len") >= cfg.k + 1) & (F.col("load") <= cfg.max_instances)
    return loaded.where(easy).drop("load"), loaded.where(~easy).drop("load")


def spread(x: DataFrame) -> DataFrame:
    """Strings dealt over as many tasks as a shuffle has: few of them in one file make many rows."""
    return x.repartition(int(x.sparkSession.conf.get("spark.sql.shuffle.partitions")), "sid")


def segment_pairs(r: DataFrame, s: DataFrame, cfg: JoinConfig, self_join: bool, index: DataFrame | None = None, letters: bool = False) -> DataFrame:
    """(rid, sid, alphas, s_len, r_unc, m, matched, ub) of the pairs that share a list; ``index`` may be a stored one.

    ``letters`` leaves out, before anything is moved by pair, those that letters rule out: the frequency test would later.
    """
    bits = lambda side: {f"{side}_sure": fr.sure_bits("pos"), f"{side}_may": fr.open_bits("pos")} if letters else {}
    r = spread(r).withColumns({"r_len": F.col("len"), "r_unc": F.col("n_unc")} | bits("r"))
    if index is None:  # what a pair is asked comes along from both sides, without a join by string
        index = qgram.build_index(spread(s).withColumns(bits("s")) if letters else spread(s), cfg.k, cfg.q, *bits("s"))
    elif letters:
        index = index.join(s.select("sid", *(c.alias(n) for n, c in bits("s").items())), "sid")
    traits = ("r_len", "r_unc", *bits("r"))
    # of two collections one may be small: what no list holds needs no probability
    probes = qgram.probe_set(r, cfg.k, cfg.q, cfg.window, cfg.occurrence, longer=not self_join, lists=None if self_join else index, carried=traits)
    if letters:
        lacks = lambda sure, may: F.bit_count(F.col(sure).bitwiseAND(F.bitwise_not(F.col(may)))) <= cfg.k
        met = qgram.probe_index(probes, index, self_join, traits, lacks("r_sure", "s_may") & lacks("s_sure", "r_may")).drop("r_sure", "r_may")
    else:
        met = qgram.probe_index(probes, index, self_join, traits)
    if cfg.generation == "rarest":
        met = rarest(met, probes, index, cfg)
    return qgram.bounded(qgram.pair_alphas(met, "s_len", "r_unc"), cfg.k, cfg.q, cfg.dependence)


def rarest(met: DataFrame, probes: DataFrame, index: DataFrame, cfg: JoinConfig) -> DataFrame:
    """The rows of ``met`` of just those pairs that meet in one of the k + 1 rarest segments of r's reach of a length.

    Of m segments at least m - k match in a similar pair, so of any k + 1 at least one does. A list's length is what
    it would cost to read it.
    """
    sizes = index.groupBy("len", "x", "w").agg(F.count("*").alias("n_list"))
    asked = probes.join(sizes, (probes["l"] == sizes["len"]) & (probes["x"] == sizes["x"]) & (probes["w"] == sizes["w"]), "left")
    cost = asked.groupBy(probes["rid"], probes["l"], probes["x"]).agg(F.sum(F.coalesce("n_list", F.lit(0))).alias("cost"))
    few = cost.groupBy("rid", "l").agg(F.slice(F.sort_array(F.collect_list(F.struct("cost", "x"))), 1, cfg.k + 1).alias("few"))
    # segments that r's window can't reach are no events, so they may be left out of any k + 1
    chosen = few.select("rid", "l", F.explode("few.x").alias("x"))
    keys = met.withColumn("l", F.col("s_len")).join(chosen, ["rid", "l", "x"], "left_semi").select("rid", "sid").distinct()
    return met.join(keys, ["rid", "sid"], "left_semi")


def pruned(pairs: DataFrame, cfg: JoinConfig) -> DataFrame:
    """The pairs that the segment filter keeps: enough segments matched, and a bound over tau."""
    kept = pairs.where(F.col("matched") >= F.col("m") - cfg.k)
    return kept.where(F.col("ub") > cfg.tau - EPS) if cfg.qgram_mode == "bound" else kept


def with_profiles(pairs: DataFrame, r: DataFrame, s: DataFrame, profile=fr.freq_profile) -> DataFrame:
    """Attach both strings' lengths and letter profiles to pairs of ids."""
    a = r.select(F.col("sid").alias("rid"), F.col("len").alias("r_len"), profile(F.col("pos")).alias("r_prof"))
    c = s.select("sid", F.col("len").alias("s_len"), profile(F.col("pos")).alias("s_prof"))
    return pairs.join(a.hint("merge"), "rid").join(c.hint("merge"), "sid")


def freq_filter(pairs: DataFrame, r: DataFrame, s: DataFrame, cfg: JoinConfig) -> DataFrame:
    """The pairs whose least frequency distance is within k and whose bound is over tau.

    The first test takes counts of places alone; distributions are made for the letters that some place leaves open and
    come with the pairs that passed it only.
    """
    counted = with_profiles(pairs, r, s, fr.letter_places)
    near = counted.where(fr.freq_lower_bound(F.col("r_prof"), F.col("s_prof")) <= cfg.k).select("rid", "sid")
    both = with_profiles(near, r, s, fr.slim_profile)
    ub = fr.freq_upper_bound(F.col("r_prof"), F.col("s_prof"), F.col("r_len"), F.col("s_len"), cfg.k)
    return both.where(ub > cfg.tau - EPS).select("rid", "sid")


def with_positions(pairs: DataFrame, r: DataFrame, s: DataFrame) -> DataFrame:
    """Attach the strings themselves, for the pairs that need them only.

    A collection is far larger in memory than its file, which is what the planner goes by: it must not collect one.
    """
    left = r.select(F.col("sid").alias("rid"), F.col("pos").alias("r_pos"))
    return pairs.join(left.hint("merge"), "rid").join(s.select("sid", F.col("pos").alias("s_pos")).hint("merge"), "sid")


def cascade(r: DataFrame, s: DataFrame, cfg: JoinConfig, self_join: bool, index: DataFrame | None = None, keep: Callable[[DataFrame], DataFrame] = lambda df: df, letters: bool = False) -> Stages:
    """All stages of a join of R with S (a self join: R is S). ``keep`` may store what several readers of the stages share.

    ``letters`` is for those who want the result only: a part of the frequency test goes before the segments' stages.
    """
    out = Stages()
    if cfg.use_qgram:
        r_easy, r_hard = _split(r, cfg)
        s_easy, s_hard = _split(s, cfg)
        out.evaluated = keep(segment_pairs(r_easy, s_easy, cfg, self_join, index, letters and cfg.use_freq).drop("alphas"))
        pairs = pruned(out.evaluated, cfg).select("rid", "sid")
        # what the index can't take meets all lengths in reach
        pairs = pairs.union(length_pairs(r_hard, s, cfg.k, self_join, "rid")).union(length_pairs(r_easy, s_hard, cfg.k, self_join))
    else:
        n = count_length_pairs(r, s, cfg.k, self_join).first()["pairs"]
        if n > cfg.pair_budget:
            raise ValueError(f"{n} pairs to compare without the index; the budget is {cfg.pair_budget}")
        pairs = length_pairs(r, s, cfg.k, self_join)
    out.candidates = pairs
    if cfg.use_freq:
        pairs = out.after_freq = keep(freq_filter(pairs, r, s, cfg))
    tested = with_positions(pairs, r, s)
    if cfg.use_cdf:
        tested = cdf_bounds(tested, cfg.k, cfg.cdf_lower).withColumn("decision", cdf_decision(cfg.tau, cfg.cdf_use))
        tested = out.decided = keep(tested)
        tested = tested.where("decision <> 'reject'")
    else:
        tested = tested.withColumn("decision", F.lit("verify"))
    checked = verify_pairs(tested, cfg.k, cfg.verifier, cfg.tau if cfg.early else None, cfg.max_worlds, skip=None if cfg.emit_prob else "accept")
    over = F.col("prob") > 0 if cfg.tau == 0 else F.round("prob", 9) > cfg.tau
    similar = checked.where(F.col("prob").isNull() | over)  # no probability: accepted by its bound
    out.result = similar.select("rid", "sid", F.round("prob", 9).alias("prob"), F.when(F.col("decision") == "accept", "cdf").otherwise("verify").alias("decided_by"))
    return out


def similarity_join(r: DataFrame, s: DataFrame, cfg: JoinConfig) -> DataFrame:
    """(rid, sid, prob, decided_by) of all similar pairs of two collections."""
    return cascade(r, s, cfg, False, letters=True).result


def similarity_self_join(s: DataFrame, cfg: JoinConfig) -> DataFrame:
    """The same within one collection, each unordered pair once; a string isn't paired with itself."""
    return cascade(s, s, cfg, True, letters=True).result


def similarity_search(queries: DataFrame, strings: DataFrame, cfg: JoinConfig, index: DataFrame | None = None, same: bool = True) -> DataFrame:
    """(rid, sid, prob, decided_by): for a few query strings their similar strings; where both sides number the ``same`` strings, others than themselves.

    The query side is small and is broadcast by the planner; a stored index isn't moved.
    """
    found = cascade(queries, strings, cfg, False, index, letters=True).result
    return found.where("rid <> sid") if same else found


def similarity_probability(pairs: DataFrame, k: int, verifier: str = "trie_lazy") -> DataFrame:
    """(rid, sid, prob) of given pairs (rid, sid, r_pos, s_pos)."""
    return verify_pairs(pairs, k, verifier).select("rid", "sid", "prob")
