"""What the cascade is compared with: brute force, search world by world, the expected distance and its overlapping index."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import frequency as fr
from ..functions import ustring as us
from ..operators.collections import lift, worlds_of
from ..operators.tables import materialize
from ..operators.verify import verify_naive
from .config import JoinConfig
from .join import cascade, length_pairs, with_positions, with_profiles


def brute_force(r: DataFrame, s: DataFrame, k: int, tau: float, self_join: bool) -> DataFrame:
    """Every pair with lengths within k over all its worlds: the ground truth for small collections."""
    probs = verify_naive(with_positions(length_pairs(r, s, k, self_join), r, s), k)
    return probs.where(F.col("prob") > 0 if tau == 0 else F.round("prob", 9) > tau).select("rid", "sid", F.round("prob", 9).alias("prob"))


def search_per_world(r: DataFrame, s: DataFrame, k: int, tau: float, self_join: bool, q: int = 3) -> DataFrame:
    """Search the index of S with each certain world of R, weigh what is found and add up: exact, exponential in R."""
    worlds = worlds_of(r).select(F.col("sid").alias("owner"), F.col("s").alias("w"), F.col("p").alias("wp"))
    worlds = materialize(worlds.withColumn("sid", F.monotonically_increasing_id()))
    found = cascade(lift(worlds, "sid", "w"), s, JoinConfig(k=k, tau=0.0, q=q), False).result.select(F.col("rid").alias("wid"), "sid", "prob")
    each = found.join(worlds.select(F.col("sid").alias("wid"), F.col("owner").alias("rid"), "wp"), "wid")
    if self_join:
        each = each.join(r.select(F.col("sid").alias("rid"), F.col("len").alias("r_len")), "rid").join(s.select("sid", F.col("len").alias("s_len")), "sid")
        each = each.where("s_len < r_len or (s_len = r_len and sid < rid)")
    total = each.groupBy("rid", "sid").agg(F.sum(F.col("wp") * F.col("prob")).alias("prob"))
    return total.where(F.round("prob", 9) > tau).select("rid", "sid", F.round("prob", 9).alias("prob"))


def expected_edit_distance(pairs: DataFrame) -> DataFrame:
    """(rid, sid, eed) of pairs (rid, sid, r_pos, s_pos): the mean distance over all worlds of both."""
    left = pairs.select("rid", "sid", "s_pos", F.explode(us.worlds(F.col("r_pos"))).alias("r"))
    both = left.select("rid", "sid", "r", F.explode(us.worlds(F.col("s_pos"))).alias("s"))
    return both.groupBy("rid", "sid").agg(F.sum(F.col("r.p") * F.col("s.p") * F.levenshtein(F.col("r.s"), F.col("s.s"))).alias("eed"))


def rival_candidates(r: DataFrame, s: DataFrame, d: float, q: int, self_join: bool) -> DataFrame:
    """(rid, sid) of pairs that the overlapping index leaves.

    Where the expected distance is at most ``d`` some worlds lie within floor(d) edits, so all but q * floor(d) of the
    longer one's runs of q letters stand in the other, at most floor(d) places off. Pairs so short that none is left
    to ask for meet by their lengths.
    """
    k = int(d)
    a = overlapping_index(r, q).select(F.col("sid").alias("rid"), "w", F.col("start").alias("at"))
    b = overlapping_index(s, q).select("sid", "w", "start")
    met = a.join(b, "w").where(F.abs(F.col("at") - F.col("start")) <= k)
    shared = met.groupBy("rid", "sid").agg(F.count_distinct("at").alias("by_r"), F.count_distinct("start").alias("by_s"))
    sized = lambda df: df.join(r.select(F.col("sid").alias("rid"), F.col("len").alias("r_len")), "rid").join(s.select("sid", F.col("len").alias("s_len")), "sid")
    need = lambda n: n - q + 1 - q * k
    kept = sized(shared).where((F.abs(F.col("r_len") - F.col("s_len")) <= k) & (F.col("by_r") >= need(F.col("r_len"))) & (F.col("by_s") >= need(F.col("s_len"))))
    if self_join:
        kept = kept.where("s_len < r_len or (s_len = r_len and sid < rid)")
    few = need(F.col("len")) <= 0
    short = length_pairs(r.where(few), s.where(few), k, self_join)
    return kept.where(F.greatest(need(F.col("r_len")), need(F.col("s_len"))) > 0).select("rid", "sid").union(short)


def eed_join(r: DataFrame, s: DataFrame, d: float, self_join: bool = True, q: int = 3) -> DataFrame:
    """(rid, sid, eed) of pairs whose expected distance is at most ``d``: the overlapping index, then pair by pair all worlds.

    The expected frequency distance, which the expected edit distance can't go below, leaves pairs out beforehand.
    """
    pairs = with_profiles(rival_candidates(r, s, d, q, self_join), r, s, fr.slim_profile)
    near = pairs.where(fr.expected_distance_floor(F.col("r_prof"), F.col("s_prof"), F.col("r_len"), F.col("s_len")) <= d + 1e-9).select("rid", "sid")
    got = expected_edit_distance(with_positions(near, r, s))
    return got.where(F.round("eed", 9) <= d).select("rid", "sid", F.round("eed", 9).alias("eed"))


def overlapping_index(strings: DataFrame, q: int) -> DataFrame:
    """(w, start, sid, p): the instances of all q letters in a row, the rival's index."""
    starts = strings.where(F.col("len") >= q).select("sid", "pos", F.explode(F.sequence(F.lit(1), F.col("len") - q + 1)).alias("start"))
    listed = starts.select("sid", "start", F.explode(us.worlds(F.slice("pos", F.col("start"), F.lit(q)))).alias("w"))
    return listed.select("w.s", "start", "sid", "w.p").withColumnRenamed("s", "w")
