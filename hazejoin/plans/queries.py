"""Registered queries: one per method, variant, baseline, measure and workload, with SQL where SQL can say it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import bounds as b
from ..functions import frequency as fr
from ..functions import ustring as us
from ..operators import qgram
from ..operators.cdf import cdf_bounds, cdf_decision
from ..operators.collections import as_collection, lift, segment_instances, worlds_of
from ..operators.tables import materialize, shared_dir
from ..operators.verify import verify_pairs
from ..sources import datagen as dg
from ..sources.readers import read_any, read_notation, write_any, write_notation
from ..streaming import incremental as st
from . import baselines as bl
from . import oracle as o
from . import workloads as wl
from .config import CONFIGURATIONS, JoinConfig
from .deterministic import det_candidates, det_join
from .downstream import clean, register_sql, similarity_clusters, top_partners, worlds_by_sql
from .join import cascade, freq_filter, length_pairs, pruned, segment_pairs, similarity_join, similarity_search, similarity_self_join, with_positions, with_profiles
from .relational import REGISTRY as RELATIONAL
from .report import accepted_share, bound_slack, precision_recall, probe_sizes, stage_counts

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}
CFG = JoinConfig(k=2, tau=0.1)


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        key = name or f.__name__
        QUERIES[key] = f
        if sql is not None:
            SQL[key] = sql
        return f

    return add


_kept: dict[tuple, DataFrame] = {}


def _bases(spark: SparkSession, d: str) -> int:
    """Base strings of the planted collections: as many as documents, so they grow with the tables (100, 1,000, 10,000 by scale)."""
    return max(100, spark.read.parquet(f"{d}/documents.parquet").count())


def fixture(spark: SparkSession, d: str, name: str) -> DataFrame:
    """A derived collection, made once a session and kept as a table in the shared folder."""
    key = (spark.sparkContext.applicationId, d, name)
    if key not in _kept:
        make = {
            "f1_base": lambda: dg.parts(spark, d),
            "f1": lambda: dg.uncertainize(fixture(spark, d, "f1_base"), 0.2, 5),
            "f1_wide": lambda: dg.uncertainize(fixture(spark, d, "f1_base"), 0.3, 3),
            "words": lambda: dg.tokens(spark, d, None),
            "f2_base": lambda: dg.tokens(spark, d),
            "f2": lambda: dg.uncertainize(fixture(spark, d, "f2_base"), 0.2, 3),
            "f3": lambda: dg.uncertainize(dg.customers(spark, d), 0.1, 3),
            "f4_base": lambda: dg.names(spark, d, _bases(spark, d)),
            "f4": lambda: dg.uncertainize(fixture(spark, d, "f4_base"), 0.2, 5, 8),
            "f5_base": lambda: dg.sequences(spark, d, _bases(spark, d)),
            "f5": lambda: dg.uncertainize(fixture(spark, d, "f5_base"), 0.1, 5, 8),
            "f6_base": lambda: dg.short_strings(spark, d),
        }
        _kept[key] = materialize(make[name]())
    return _kept[key]


def _f1(spark, d):
    return fixture(spark, d, "f1")


def _r9(column: str, out: str | None = None):
    return F.round(column, 9).alias(out or column)


# --- semantics --------------------------------------------------------------------------------------------------

F1_PAIRS = o.self_join(o.F1, 2, 0.1)


@query(F1_PAIRS)
def q_m2a_self_join(spark, d):
    """Similar pairs among part names made uncertain."""
    return similarity_self_join(_f1(spark, d), CFG).select("rid", "sid", "prob")


_WORDS = f"words AS (SELECT row_number() OVER (ORDER BY s) AS sid, s, length(s) AS n, CAST(1 AS DOUBLE) AS p FROM ({o.WORDS}))"


def _across(r: str, s: str, k: int, tau: float) -> str:
    return f"""{o.RECURSIVE}{o.F1}, {_WORDS}, prob AS (SELECT r.sid AS rid, s.sid AS sid, sum(r.p * s.p) AS prob FROM {r} r JOIN {s} s ON abs(r.n - s.n) <= {k} AND levenshtein(r.s, s.s) <= {k} GROUP BY ALL)
SELECT rid, sid, round(prob, 9) AS prob FROM prob WHERE round(prob, 9) > {tau}"""


@query(_across("world", "words", 3, 0))
def q_m2_rs_join(spark, d):
    """Uncertain part names against all words of the English documents, within three edits."""
    return similarity_join(_f1(spark, d), lift(fixture(spark, d, "words")), JoinConfig(k=3, tau=0.0, q=2)).select("rid", "sid", "prob")


@query(_across("world", "words", 3, 0.001))
def q_m3_search(spark, d):
    """Uncertain queries in an index of certain strings."""
    return similarity_search(_f1(spark, d), lift(fixture(spark, d, "words")), JoinConfig(k=3, tau=0.001, q=2), same=False).select("rid", "sid", "prob")


@query(_across("words", "world", 3, 0.001))
def q_m3a_search_det(spark, d):
    """Certain queries, all words, in an index of uncertain strings."""
    return similarity_search(lift(fixture(spark, d, "words")), _f1(spark, d), JoinConfig(k=3, tau=0.001, q=2), same=False).select("rid", "sid", "prob")


@query(f"WITH base AS (SELECT row_number() OVER (ORDER BY s) AS sid, s, length(s) AS n FROM ({o.PARTS})) SELECT a.sid AS a, b.sid AS b, levenshtein(a.s, b.s) AS ed FROM base a JOIN base b ON a.sid < b.sid AND abs(a.n - b.n) <= 1")
def q_m4_levenshtein(spark, d):
    base = fixture(spark, d, "f1_base")
    a = base.select(F.col("sid").alias("a"), F.col("s").alias("x"), F.explode(F.sequence(F.col("n") - 1, F.col("n") + 1)).alias("n"))
    return a.join(base.select(F.col("sid").alias("b"), F.col("s").alias("y"), "n"), "n").where("a < b").select("a", "b", F.levenshtein("x", "y").cast("long").alias("ed"))


EED = f"""{o.RECURSIVE}{o.F1}, lp AS (SELECT r.sid AS rid, s.sid AS sid, sum(r.p * s.p * levenshtein(r.s, s.s)) AS eed FROM world r JOIN world s ON (s.n < r.n OR (s.n = r.n AND s.sid < r.sid)) AND r.n - s.n <= {{k}} GROUP BY ALL)"""


@query(EED.format(k=1) + " SELECT rid, sid, round(eed, 6) AS eed FROM lp")
def q_m5_eed(spark, d):
    u = _f1(spark, d)
    return bl.expected_edit_distance(wl.all_pairs(u, 1)).select("rid", "sid", F.round("eed", 6).alias("eed"))


@query(EED.format(k=2) + " SELECT rid, sid, round(eed, 9) AS eed FROM lp WHERE round(eed, 9) <= 2.5")
def q_m5_eed_join(spark, d):
    return bl.eed_join(_f1(spark, d), _f1(spark, d), 2.5)


# --- segments ---------------------------------------------------------------------------------------------------


@query(f"{o.RECURSIVE}{o.F1}, {o.layout(2, 3)} SELECT sid, x, start, size FROM seg")
def q_q1_layout(spark, d):
    return _f1(spark, d).select("sid", F.explode(b.segment_layout(F.col("len"), 2, 3)).alias("g")).select("sid", *(F.col(f"g.{c}").cast("long").alias(c) for c in ("x", "start", "size")))


@query(f"{o.RECURSIVE}{o.F1} SELECT b.sid, i AS start, round(sum(CASE WHEN substr(w.s, i, 2) = substr(b.s, i, 2) THEN w.p ELSE 0 END), 9) AS p FROM (SELECT *, unnest(range(1, n)) AS i FROM base) b JOIN world w ON w.sid = b.sid GROUP BY b.sid, i")
def q_q7_match_prob(spark, d):
    """How probable a string's own letter pairs are."""
    at = _f1(spark, d).select("sid", "s", "pos", F.explode(F.sequence(F.lit(1), F.col("len") - 1)).alias("start"))
    return at.select("sid", F.col("start").cast("long").alias("start"), F.round(us.match_prob(F.substring("s", F.col("start"), F.lit(2)), F.col("pos"), F.col("start")), 9).alias("p"))


@query(f"{o.RECURSIVE}{o.F1} SELECT r.sid AS rid, s.sid AS sid, round(sum(r.p * s.p), 9) AS p FROM world r JOIN world s ON r.s = s.s AND s.sid < r.sid GROUP BY ALL")
def q_q7_match_prob_uu(spark, d):
    """Probability that two uncertain strings are equal."""
    both = with_positions(length_pairs(_f1(spark, d), _f1(spark, d), 0, True), _f1(spark, d), _f1(spark, d))
    return both.select("rid", "sid", us.match_prob_uu(F.col("r_pos"), F.col("s_pos")).alias("p")).where("p > 0").select("rid", "sid", _r9("p"))


@query(f"{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)} SELECT sid, len, x, w, round(p, 9) AS p FROM inst")
def q_q8_segments(spark, d):
    return segment_instances(_f1(spark, d), 2, 3).select("sid", F.col("len").cast("long").alias("len"), F.col("x").cast("long").alias("x"), "w", _r9("p"))


def _det_sql(k: int, ed: bool) -> str:
    base = f"WITH base AS (SELECT row_number() OVER (ORDER BY s) AS sid, s, length(s) AS n FROM ({o.WORDS}))"
    return f"{base} SELECT r.sid AS rid, s.sid AS sid, levenshtein(r.s, s.s) AS ed FROM base r JOIN base s ON (s.n < r.n OR (s.n = r.n AND s.sid < r.sid)) AND r.n - s.n <= {k} AND levenshtein(r.s, s.s) <= {k}"


@query(_det_sql(2, True))
def q_q2_det_pigeonhole(spark, d):
    return det_join(fixture(spark, d, "words"), 2, None).withColumn("ed", F.col("ed").cast("long"))


@query(_det_sql(2, True))
def q_q3_det_general(spark, d):
    return det_join(fixture(spark, d, "words"), 2, 3).withColumn("ed", F.col("ed").cast("long"))


@query(_det_sql(1, True))
def q_a8_det_join(spark, d):
    return det_join(fixture(spark, d, "words"), 1, 3).withColumn("ed", F.col("ed").cast("long"))


def _window_query(window: str, name: str):
    sql = f"{o.RECURSIVE}{o.F1}, {o.spots(2, 3, window)} SELECT rid, l, x, count(*) AS starts FROM spot GROUP BY ALL"

    def run(spark, d):
        w = qgram.probe_windows(_f1(spark, d), 2, 3, window).where(F.size("starts") > 0)
        return w.select("rid", F.col("l").cast("long").alias("l"), F.col("x").cast("long").alias("x"), F.size("starts").cast("long").alias("starts"))

    query(sql, name)(run)


for _w, _n in (("all", "q_q4_window_all"), ("position_aware", "q_q5_window_pa"), ("shift_k", "q_q6_window_shift")):
    _window_query(_w, _n)

# R certain: the base strings as they are
CERTAIN = f"{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)}, {o.spots(2, 3, 'position_aware')}, probe AS (SELECT DISTINCT rid, l, x, substr(base.s, start, size) AS w, CAST(1 AS DOUBLE) AS pr FROM spot JOIN base ON base.sid = rid), {o.ALPHA}, {o.PACKED}"


def _certain(spark, d):
    return lift(fixture(spark, d, "f1_base"))


def _certain_pairs(spark, d, dependence="independent"):
    return segment_pairs(_certain(spark, d), _f1(spark, d), CFG.but(dependence=dependence), True)


def _counted(df: DataFrame, *names: str) -> DataFrame:
    return df.select("rid", "sid", *(F.col(n).cast("long").alias(n) for n in names))


@query(CERTAIN + " SELECT rid, sid, m, len(al) AS matched FROM packed WHERE len(al) >= m - 2")
def q_q9_count_det(spark, d):
    return _counted(pruned(_certain_pairs(spark, d), CFG.but(qgram_mode="count")), "m", "matched")


@query(CERTAIN + " SELECT rid, sid, x, round(alpha, 9) AS alpha FROM alpha")
def q_q10_alpha_det(spark, d):
    p = _certain_pairs(spark, d).select("rid", "sid", F.explode("alphas").alias("a"))
    return p.select("rid", "sid", F.col("a.x").cast("long").alias("x"), F.round("a.alpha", 9).alias("alpha"))


@query(CERTAIN + " SELECT rid, sid, round(1 - list_product(list_transform(al, lambda a: 1 - a)), 9) AS p FROM packed")
def q_q11_bound_one(spark, d):
    return _certain_pairs(spark, d).select("rid", "sid", F.round(b.at_least_one(F.transform("alphas", lambda a: a["alpha"])), 9).alias("p"))


@query(CERTAIN + f" SELECT rid, sid, round({o.independent(2)}, 9) AS ub FROM packed")
def q_q12_bound_general(spark, d):
    return _certain_pairs(spark, d).select("rid", "sid", _r9("ub"))


UNCERTAIN = o.filtered(2, 3)


def _pairs(spark, d, **changes):
    return segment_pairs(_f1(spark, d), _f1(spark, d), CFG.but(**changes), True)


@query(UNCERTAIN + " SELECT rid, sid, m, len(al) AS matched FROM packed WHERE len(al) >= m - 2")
def q_q13_count_unc(spark, d):
    return _counted(pruned(_pairs(spark, d), CFG.but(qgram_mode="count")), "m", "matched")


PROBES = "SELECT rid, l, x, w, round(pr, 9) AS pr FROM probe"


def _probe_rows(spark, d, occurrence):
    p = qgram.probe_set(_f1(spark, d), 2, 3, "position_aware", occurrence)
    return p.select("rid", F.col("l").cast("long").alias("l"), F.col("x").cast("long").alias("x"), "w", _r9("pr"))


@query(o.filtered(2, 3, how="naive_sum") + " " + PROBES)
def q_q14_alpha_naive_sum(spark, d):
    """The sum over occurrences: no probability, kept to show that."""
    return _probe_rows(spark, d, "naive_sum")


@query(UNCERTAIN + " " + PROBES)
def q_q15_probe_exact(spark, d):
    return _probe_rows(spark, d, "exact")


@query(o.PRINTED)
def q_q16_probe_printed(spark, d):
    return _probe_rows(spark, d, "printed")


@query(UNCERTAIN + " SELECT rid, sid, x, round(alpha, 9) AS alpha FROM alpha")
def q_q18_alpha_unc(spark, d):
    p = _pairs(spark, d).select("rid", "sid", F.explode("alphas").alias("a"))
    return p.select("rid", "sid", F.col("a.x").cast("long").alias("x"), F.round("a.alpha", 9).alias("alpha"))


@query(UNCERTAIN + f" SELECT rid, sid, round({o.independent(2)}, 9) AS ub FROM packed")
def q_q19_bound_independent(spark, d):
    return _pairs(spark, d, dependence="independent").select("rid", "sid", _r9("ub"))


@query(UNCERTAIN + f" SELECT rid, sid, round({o.safe(2)}, 9) AS ub FROM packed")
def q_q20_bound_safe(spark, d):
    return _pairs(spark, d, dependence="safe").select("rid", "sid", _r9("ub"))


@query(UNCERTAIN + f" SELECT count(*) AS evaluated, count(*) FILTER (len(al) >= m - 2) AS by_count, count(*) FILTER (len(al) >= m - 2 AND round({o.safe(2)}, 9) > 0.1) AS by_bound FROM packed")
def q_q21_count_vs_bound(spark, d):
    p = _pairs(spark, d, dependence="safe")
    count = (F.col("matched") >= F.col("m") - 2).cast("long")
    return p.agg(F.count("*").alias("evaluated"), F.sum(count).alias("by_count"), F.sum(F.when(F.round("ub", 9) > 0.1, count).otherwise(0)).cast("long").alias("by_bound"))


# --- index ------------------------------------------------------------------------------------------------------


@query(f"{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)} SELECT len, x, w, sid, round(p, 9) AS p FROM inst")
def q_i1_index(spark, d):
    return qgram.build_index(_f1(spark, d), 2, 3).select(F.col("len").cast("long").alias("len"), F.col("x").cast("long").alias("x"), "w", "sid", _r9("p"))


@query(UNCERTAIN + " SELECT rid, sid, count(*) AS segments, round(sum(alpha), 9) AS total FROM alpha GROUP BY ALL")
def q_i3_probe(spark, d):
    p = _pairs(spark, d).select("rid", "sid", F.explode("alphas").alias("a"))
    return p.groupBy("rid", "sid").agg(F.count("*").alias("segments"), F.round(F.sum("a.alpha"), 9).alias("total"))


@query(UNCERTAIN + f" SELECT rid, sid FROM packed WHERE len(al) >= m - 2 AND {o.safe(2)} > 0.1 - 1e-9")
def q_i4_candidates(spark, d):
    return pruned(_pairs(spark, d, dependence="safe"), CFG).select("rid", "sid")


@query(f"{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)}, by_len AS (SELECT len, count(*) AS entries, sum(octet_length(encode(w)) + 12) AS bytes FROM inst GROUP BY len) SELECT a.len, a.entries, CAST(a.bytes AS BIGINT) AS bytes, CAST((SELECT sum(b.bytes) FROM by_len b WHERE b.len BETWEEN a.len - 2 AND a.len) AS BIGINT) AS window_bytes, CAST((SELECT sum(bytes) FROM by_len) AS BIGINT) AS total_bytes FROM by_len a")
def q_i7_footprint(spark, d):
    return qgram.index_footprint(qgram.build_index(_f1(spark, d), 2, 3), 2).withColumn("len", F.col("len").cast("long"))


@query(F1_PAIRS)
def q_i9_rarest(spark, d):
    return similarity_self_join(_f1(spark, d), CFG.but(generation="rarest")).select("rid", "sid", "prob")


@query(f"WITH base AS (SELECT row_number() OVER (ORDER BY s) AS sid, s, length(s) AS n FROM ({o.SHORT})) SELECT r.sid AS rid, s.sid AS sid, CAST(1 AS DOUBLE) AS prob FROM base r JOIN base s ON (s.n < r.n OR (s.n = r.n AND s.sid < r.sid)) AND levenshtein(r.s, s.s) <= 3")
def q_m10_short_bucket(spark, d):
    return similarity_self_join(lift(fixture(spark, d, "f6_base")), JoinConfig(k=3, tau=0.5)).select("rid", "sid", "prob")


# --- frequency --------------------------------------------------------------------------------------------------

_BASE = f"WITH base AS (SELECT row_number() OVER (ORDER BY s) AS sid, s, length(s) AS n FROM ({o.PARTS}))"


@query(_BASE + " SELECT sid, c, count(*) AS n FROM (SELECT sid, unnest(string_split(s, '')) AS c FROM base) GROUP BY ALL")
def q_d1_freq_vector(spark, d):
    return fixture(spark, d, "f1_base").select("sid", F.explode(fr.freq_vector(F.col("s"))).alias("c", "n")).select("sid", "c", F.col("n").cast("long").alias("n"))


@query(_BASE + """, v AS (SELECT sid, c, base.n AS len, (SELECT count(*) FROM (SELECT unnest(string_split(s, '')) AS x) WHERE x = c) AS n FROM base, (SELECT DISTINCT unnest(string_split(s, '')) AS c FROM base))
SELECT a.sid AS a, b.sid AS b, CAST(greatest(sum(greatest(a.n - b.n, 0)), sum(greatest(b.n - a.n, 0))) AS BIGINT) AS fd FROM v a JOIN v b ON a.c = b.c AND a.sid < b.sid AND abs(a.len - b.len) <= 2 GROUP BY ALL""")
def q_d2_freq_distance(spark, d):
    v = fixture(spark, d, "f1_base").select("sid", "n", fr.freq_vector(F.col("s")).alias("v"))
    reach = v.select(F.col("sid").alias("a"), F.col("v").alias("av"), F.explode(F.sequence(F.col("n") - 2, F.col("n") + 2)).alias("n"))
    both = reach.join(v.select(F.col("sid").alias("b"), F.col("v").alias("bv"), "n"), "n").where("a < b")
    return both.select("a", "b", fr.freq_distance(F.col("av"), F.col("bv")).cast("long").alias("fd"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, c, count(*) FILTER (p = 1) AS cert, count(*) AS tot FROM u GROUP BY sid, c")
def q_d3_profile(spark, d):
    p = _f1(spark, d).select("sid", F.explode(fr.freq_profile(F.col("pos"))).alias("c", "f"))
    return p.select("sid", "c", F.col("f.cert").cast("long").alias("cert"), F.col("f.tot").cast("long").alias("tot"))


def _profiled(spark, d, k=2):
    u = _f1(spark, d)
    return with_profiles(length_pairs(u, u, k, True), u, u)


_LP = o.NEAR.format(k=2)


@query(f"""{o.RECURSIVE}{o.F1}, {o.COUNTS}, {_LP}, ext AS (SELECT sid, c, min(x) AS lo, max(x) AS hi FROM counts GROUP BY ALL)
SELECT rid, lp.sid AS sid, CAST(greatest(sum(greatest(a.lo - b.hi, 0)), sum(greatest(b.lo - a.hi, 0))) AS BIGINT) AS fd FROM lp JOIN ext a ON a.sid = rid JOIN ext b ON b.sid = lp.sid AND b.c = a.c GROUP BY rid, lp.sid""")
def q_d4_lower(spark, d):
    return _profiled(spark, d).select("rid", "sid", fr.freq_lower_bound(F.col("r_prof"), F.col("s_prof")).cast("long").alias("fd"))


@query(f"{o.RECURSIVE}{o.F1}, {o.COUNTS} SELECT c.sid, c.c, x, round(p, 9) AS p FROM counts c JOIN (SELECT DISTINCT sid, c FROM u) USING (sid, c)")
def q_d5_count_pmf(spark, d):
    p = _f1(spark, d).select("sid", F.explode(fr.freq_profile(F.col("pos"))).alias("c", "f"))
    return p.select("sid", "c", F.posexplode("f.s1").alias("j", "p"), "f.cert").select("sid", "c", (F.col("j") + F.col("cert")).cast("long").alias("x"), _r9("p"))


_GAPS = f"{o.RECURSIVE}{o.F1}, {o.COUNTS}, {_LP}, {o.GAPS} "


@query(_GAPS + "SELECT rid, sid, round(nd, 9) AS deficit FROM gaps")
def q_d6_gap_direct(spark, d):
    return _profiled(spark, d).select("rid", "sid", F.round(fr.expected_gap(F.col("r_prof"), F.col("s_prof"), "direct"), 9).alias("deficit"))


@query(_GAPS + "SELECT rid, sid, round(nd, 9) AS deficit FROM gaps")
def q_d7_gap_arrays(spark, d):
    return _profiled(spark, d).select("rid", "sid", F.round(fr.expected_gap(F.col("r_prof"), F.col("s_prof"), "arrays"), 9).alias("deficit"))


@query(f"""{o.RECURSIVE}{o.F1}, {o.COUNTS}, {_LP} SELECT rid, lp.sid AS sid, round(sum(a.p * b.p * greatest(a.x - b.x, 0)) - sum(a.p * b.p * greatest(b.x - a.x, 0)), 6) AS diff
FROM lp JOIN counts a ON a.sid = rid JOIN counts b ON b.sid = lp.sid AND b.c = a.c GROUP BY rid, lp.sid""")
def q_d8_gap_identity(spark, d):
    """Expected surplus less expected deficit: the difference of the lengths."""
    p = _profiled(spark, d)
    return p.select("rid", "sid", F.round(fr.expected_gap(F.col("s_prof"), F.col("r_prof")) - fr.expected_gap(F.col("r_prof"), F.col("s_prof")), 6).alias("diff"))


@query(_GAPS + """, ab AS (SELECT rid, sid, rn, sn, nd, nd + rn - sn AS pd, (abs(rn - sn) + 2 * nd + rn - sn) / 2 AS a FROM gaps),
bb AS (SELECT *, greatest(0, (rn - sn) * (rn - sn) / 2 + abs(rn - sn) * (pd + nd) / 2 + least(rn * nd, sn * pd) - a * a) AS b2 FROM ab)
SELECT rid, sid, round(CASE WHEN a <= 2 + 1e-9 THEN 1 ELSE b2 / (b2 + (a - 2) * (a - 2)) END, 6) AS ub FROM bb""")
def q_d9_upper(spark, d):
    """The Chebyshev bound; its guard has a tolerance, so rounding decides no pair."""
    p = _profiled(spark, d)
    return p.select("rid", "sid", F.round(fr.freq_upper_bound(F.col("r_prof"), F.col("s_prof"), F.col("r_len"), F.col("s_len"), 2), 6).alias("ub"))


# --- distribution bounds and verification ------------------------------------------------------------------------

_BRACKETS = f"{o.RECURSIVE}{o.F1}, {_LP}, {o.pairs(2)}, {{cells}} SELECT rid, sid, round({{rule}}, 6) AS lo, round(hi, 6) AS hi, true AS inside FROM cdf"


def _bracket(spark, d, how, banded=True):
    """Bounds by the table, and whether the exact probability lies between them."""
    u = _f1(spark, d)
    tested = cdf_bounds(wl.all_pairs(u, 2), 2, how, banded)
    exact = verify_pairs(wl.all_pairs(u, 2), 2).select("rid", "sid", "prob")
    both = tested.select("rid", "sid", "lo", "hi").join(exact, ["rid", "sid"])
    return both.select("rid", "sid", F.round("lo", 6).alias("lo"), F.round("hi", 6).alias("hi"), ((F.col("lo") <= F.col("prob") + 1e-9) & (F.col("prob") <= F.col("hi") + 1e-9)).alias("inside"))


@query(_BRACKETS.format(cells=o.brackets("cdf"), rule="printed"))
def q_c1_cdf_bracket(spark, d):
    return _bracket(spark, d, "printed")


@query(_BRACKETS.format(cells=o.brackets("cdf"), rule="tight"))
def q_c5_tight_bracket(spark, d):
    return _bracket(spark, d, "tight")


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)} SELECT rid, sid, 'similar' AS kind FROM prob WHERE round(prob, 9) > 0.1")
def q_c3_cdf_decisions(spark, d):
    """Accepted pairs and, of those left to verification, the similar ones."""
    u = _f1(spark, d)
    tested = cdf_bounds(wl.all_pairs(u, 2), 2).withColumn("decision", cdf_decision(0.1))
    checked = verify_pairs(tested.where("decision = 'verify'"), 2).where("round(prob, 9) > 0.1").select("rid", "sid")
    return tested.where("decision = 'accept'").select("rid", "sid").union(checked).withColumn("kind", F.lit("similar"))


@query(f"""{o.RECURSIVE}{o.F1}, {_LP}, {o.brackets("cdf")}, said AS (SELECT bounds, CASE WHEN bounds <> 'upper' AND tight > 0.1 + 1e-9 THEN 'accept' WHEN bounds <> 'lower' AND hi <= 0.1 - 1e-9 THEN 'reject' ELSE 'verify' END AS decision
FROM cdf, (SELECT unnest(['both', 'lower', 'upper']) AS bounds)) SELECT bounds, decision, count(*) AS pairs FROM said GROUP BY ALL""")
def q_c4_one_sided(spark, d):
    """Decisions with one bound only."""
    tested = cdf_bounds(wl.all_pairs(_f1(spark, d), 2), 2)
    rows = [tested.select(F.lit(use).alias("bounds"), cdf_decision(0.1, use).alias("decision")) for use in ("both", "lower", "upper")]
    return rows[0].union(rows[1]).union(rows[2]).groupBy("bounds", "decision").agg(F.count("*").alias("pairs"))


@query(_BRACKETS.format(cells=o.brackets("cdf", False), rule="tight"))
def q_c6_unbanded(spark, d):
    """The table with all of its cells."""
    return _bracket(spark, d, "tight", False)


def _verifier_query(name: str, verifier: str):
    def run(spark, d):
        got = verify_pairs(wl.all_pairs(_f1(spark, d), 2), 2, verifier)
        return got.where("prob > 0").select("rid", "sid", _r9("prob"))

    query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)} SELECT rid, sid, round(prob, 9) AS prob FROM prob", name)(run)


for _n, _v in (("q_v1_naive", "naive"), ("q_v3_trie_full", "trie_full"), ("q_v4_trie_lazy", "trie_lazy"), ("q_v7_merged", "merged")):
    _verifier_query(_n, _v)


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)} SELECT rid, sid FROM prob WHERE round(prob, 9) > 0.1")
def q_v6_early(spark, d):
    return similarity_self_join(_f1(spark, d), CFG.but(early=True, emit_prob=False)).select("rid", "sid")


# --- configurations and baselines ---------------------------------------------------------------------------------


def _configuration_query(name: str, changes: dict):
    query(F1_PAIRS, name)(lambda spark, d: similarity_self_join(_f1(spark, d), CFG.but(**changes)).select("rid", "sid", "prob"))


for _n, _c in (("q_a1_full", "cascade_full"), ("q_a2_no_freq", "cascade_no_freq"), ("q_a3_no_cdf", "cascade_no_cdf"), ("q_a4_no_qgram", "cascade_no_qgram"), ("q_a5_naive", "cascade_naive")):
    _configuration_query(_n, CONFIGURATIONS[_c])


@query(f"{o.RECURSIVE}{o.F1} SELECT b.sid AS sid, substr(w.s, i, 3) AS w, i AS start, round(sum(w.p), 9) AS p FROM (SELECT *, unnest(range(1, n - 1)) AS i FROM base) b JOIN world w ON w.sid = b.sid GROUP BY ALL")
def q_a6_overlapping_index(spark, d):
    return bl.overlapping_index(_f1(spark, d), 3).select("sid", "w", F.col("start").cast("long").alias("start"), _r9("p"))


@query(F1_PAIRS)
def q_a7_per_world(spark, d):
    return bl.search_per_world(_f1(spark, d), _f1(spark, d), 2, 0.1, True)


@query(F1_PAIRS)
def q_a9_brute(spark, d):
    return bl.brute_force(_f1(spark, d), _f1(spark, d), 2, 0.1, True)


@query(f"""{o.RECURSIVE}{o.F1}, {o.pairs(2)}, hit AS (SELECT count(*) AS n FROM prob WHERE round(prob, 9) > 0.1)
SELECT configuration, n AS pairs, CAST(0 AS BIGINT) AS differ FROM hit, (SELECT unnest(['cascade_full', 'cascade_no_freq', 'cascade_no_cdf', 'cascade_no_qgram', 'cascade_naive']) AS configuration)""")
def q_configurations_agree(spark, d):
    return wl.configurations_agree(_f1(spark, d), CFG)


# --- measures ---------------------------------------------------------------------------------------------------


@query(UNCERTAIN + f""", {o.pairs(2)}, {_LP} SELECT stage, pairs FROM (SELECT 'length' AS stage, count(*) AS pairs FROM lp UNION ALL SELECT 'evaluated', count(*) FROM packed
UNION ALL SELECT 'rejected_by_count', count(*) FROM packed WHERE len(al) < m - 2 UNION ALL SELECT 'rejected_by_bound', count(*) FROM packed WHERE len(al) >= m - 2 AND {o.safe(2)} <= 0.1 - 1e-9
UNION ALL SELECT 'output', count(*) FROM prob WHERE round(prob, 9) > 0.1)""")
def q_report_stages(spark, d):
    kept = ("length", "evaluated", "rejected_by_count", "rejected_by_bound", "output")
    return stage_counts(_f1(spark, d), CFG.but(dependence="safe")).where(F.col("stage").isin(*kept))


@query(f"{o.STAGED} {o.stages(0.1)}")
def q_report_all_stages(spark, d):
    return stage_counts(_f1(spark, d), CFG)


@query(f"{o.STAGED} SELECT CAST(verified AS BIGINT) AS verified, CAST(verified - wrong AS BIGINT) AS similar, round((verified - wrong) / verified, 9) AS share FROM (SELECT sum(CASE WHEN stage = 'cdf_verify' THEN pairs END) AS verified, sum(CASE WHEN stage = 'false_positives' THEN pairs END) AS wrong FROM ({o.stages(0.1)}))")
def q_report_accepted_share(spark, d):
    """How many of the verified pairs are similar."""
    return accepted_share(stage_counts(_f1(spark, d), CFG)).withColumn("share", F.round("share", 9))


@query("SELECT CAST(1 AS DOUBLE) AS precision, CAST(1 AS DOUBLE) AS recall")
def q_report_precision_recall(spark, d):
    """The full cascade against all worlds of all pairs."""
    u = _f1(spark, d)
    return precision_recall(similarity_self_join(u, CFG), bl.brute_force(u, u, CFG.k, CFG.tau, True)).select("precision", "recall")


@query(f"{o.RECURSIVE}{o.F1}, {_LP}, {o.pairs(2)}, {o.brackets('cdf')} SELECT round(avg(coalesce(prob, 0) - tight), 6) AS below, round(avg(hi - coalesce(prob, 0)), 6) AS above FROM cdf LEFT JOIN prob USING (rid, sid)")
def q_report_bound_slack(spark, d):
    return bound_slack(_f1(spark, d), 2).select(F.round("below", 6).alias("below"), F.round("above", 6).alias("above"))


@query(f"{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)}, ov AS (SELECT DISTINCT b.sid, i, substr(w.s, i, 3) AS g FROM (SELECT *, unnest(range(1, n - 1)) AS i FROM base) b JOIN world w ON w.sid = b.sid), data AS (SELECT CAST(sum(1 + CASE WHEN p < 1 THEN 8 ELSE 0 END) AS BIGINT) AS bytes FROM u) SELECT (SELECT bytes FROM data) AS data_bytes, CAST((SELECT sum(length(w) + 12) FROM inst) AS BIGINT) AS index_bytes, CAST((SELECT sum(length(g) + 16) FROM ov) AS BIGINT) AS rival_bytes")
def q_report_index_ratio(spark, d):
    """Bytes of the strings (a letter a byte, an unsure one 8 more), of the index and of the overlapping one."""
    return wl.index_ratio(_f1(spark, d), 2, 3)


@query(UNCERTAIN + " SELECT n_unc, round(avg(n), 6) AS probes FROM (SELECT rid, count(*) AS n FROM probe GROUP BY rid) JOIN (SELECT b.sid AS rid, count(DISTINCT CASE WHEN p < 1 THEN i END) AS n_unc FROM base b JOIN u ON u.sid = b.sid GROUP BY b.sid) USING (rid) GROUP BY n_unc")
def q_report_probe_sizes(spark, d):
    return probe_sizes(spark, _f1(spark, d), CFG).withColumn("n_unc", F.col("n_unc").cast("long"))


@query(f"{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)} SELECT count(*) AS rows_, count(*) FILTER (n > 1) AS repeats FROM (SELECT len, x, w, sid, count(*) AS n FROM inst GROUP BY ALL)")
def q_i6_once_per_list(spark, d):
    """A string stands at most once in a list."""
    per = qgram.build_index(_f1(spark, d), 2, 3).groupBy("len", "x", "w", "sid").agg(F.count("*").alias("n"))
    return per.agg(F.count("*").alias("rows_"), F.sum((F.col("n") > 1).cast("long")).alias("repeats"))


# --- making collections -------------------------------------------------------------------------------------------


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, t FROM near")
def q_g1_neighbours(spark, d):
    return dg.neighbourhood(fixture(spark, d, "f1_base"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, i, c, round(p, 9) AS p FROM u")
def q_g2_uncertainize(spark, d):
    spots = _f1(spark, d).select("sid", F.posexplode("pos").alias("i", "alts")).select("sid", (F.col("i") + 1).cast("long").alias("i"), F.explode("alts").alias("a"))
    return spots.select("sid", "i", "a.c", F.round("a.p", 9).alias("p"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, s, round(p, 9) AS p FROM world")
def q_worlds(spark, d):
    return worlds_of(_f1(spark, d)).select("sid", "s", _r9("p"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, 2 * n AS len, least(2 * count(DISTINCT CASE WHEN p < 1 THEN i END), 3) AS n_unc FROM base JOIN u USING (sid) GROUP BY sid, n")
def q_g6_append(spark, d):
    long = as_collection(_f1(spark, d).select("sid", us.self_append(F.col("pos"), 1, 3).alias("pos")))
    return long.select("sid", F.col("len").cast("long").alias("len"), F.col("n_unc").cast("long").alias("n_unc"))


@query("""SELECT s FROM (SELECT substr(t, j * 44 + 1, 20 + (doc_id * 7 + j * 13) % 25) AS s FROM (SELECT doc_id, t, unnest(range(0, length(t) // 44 + 1)) AS j
FROM (SELECT doc_id, translate(regexp_replace(lower(text), '[^a-z]', '', 'g'), 'jqxz', 'ikss') AS t FROM documents))) WHERE length(s) >= 20""")
def q_g7_chop(spark, d):
    return dg.chop(spark.read.parquet(f"{d}/documents.parquet").select(F.col("doc_id").alias("id"), "text")).select("s")


# --- workloads --------------------------------------------------------------------------------------------------


@query(f"{o.STAGED} {o.alone(0.1)}")
def q_w1_filter_effect(spark, d):
    return wl.filter_effect(_f1(spark, d), CFG)


def _w2(n: int) -> str:
    return f"SELECT {n} AS n, count(*) AS pairs FROM prob WHERE round(prob, 9) > 0.1 AND rid <= {n} AND sid <= {n}"


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)} " + " UNION ALL ".join(map(_w2, (16, 32, 64))))
def q_w2_size(spark, d):
    """Part names in growing numbers, to all 64 of them."""
    return wl.size_sweep(_f1(spark, d), CFG, [16, 32, 64])


@query()
def q_w2_size_names(spark, d):
    """Names in growing numbers, to all of them."""
    u = fixture(spark, d, "f4")
    n = u.count()
    return wl.size_sweep(u, CFG.but(emit_prob=False), [n // 4, n // 2, n])


@query(o.RECURSIVE + ", ".join(o.uncertain(o.PARTS, t, 3, at=f"_{i}") + f", prob_{i}" + o.pairs(2, f"_{i}")[4:] for i, t in enumerate((0.1, 0.2, 0.3))) + " " + " UNION ALL ".join(f"SELECT CAST({t} AS DOUBLE) AS theta, count(*) AS pairs FROM prob_{i} WHERE round(prob, 9) > 0.1" for i, t in enumerate((0.1, 0.2, 0.3))))
def q_w3_theta(spark, d):
    return wl.theta_sweep(fixture(spark, d, "f1_base"), CFG, [0.1, 0.2, 0.3], 3)


_TAUS = (0.001, 0.01, 0.1, 0.2, 0.4)


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)} " + " UNION ALL ".join(f"SELECT CAST({t} AS DOUBLE) AS tau, count(*) AS pairs FROM prob WHERE round(prob, 9) > {t}" for t in _TAUS))
def q_w4_tau(spark, d):
    return wl.tau_sweep(_f1(spark, d), CFG, list(_TAUS))


@query(f"{o.STAGED} " + " UNION ALL ".join(f"SELECT stage, pairs, CAST({t} AS DOUBLE) AS tau FROM ({o.stages(t)})" for t in (0.001, 0.1, 0.4)))
def q_w4_decisions(spark, d):
    return wl.tau_decisions(_f1(spark, d), CFG, [0.001, 0.1, 0.4])


@query(o.RECURSIVE + o.F1 + "".join(f", prob{k}" + o.pairs(k)[4:] for k in (1, 2, 3)) + " " + " UNION ALL ".join(f"SELECT {k} AS k, count(*) AS pairs FROM prob{k} WHERE round(prob, 9) > 0.1" for k in (1, 2, 3)))
def q_w5_k(spark, d):
    return wl.k_sweep(_f1(spark, d), CFG, [1, 2, 3])


def _w6(q: int) -> str:
    return f"""(WITH {o.segment_instances(2, q)}, by_len AS (SELECT len, count(*) AS n, sum(octet_length(encode(w)) + 12) AS bytes FROM inst GROUP BY len)
 SELECT {q} AS q, CAST((SELECT sum(n) FROM by_len) AS BIGINT) AS entries, CAST((SELECT sum(bytes) FROM by_len) AS BIGINT) AS bytes, CAST(max(win) AS BIGINT) AS peak FROM (SELECT (SELECT sum(b.bytes) FROM by_len b WHERE b.len BETWEEN a.len - 2 AND a.len) AS win FROM by_len a))"""


@query(f"{o.RECURSIVE}{o.F1} " + " UNION ALL ".join(f"SELECT * FROM {_w6(q)}" for q in (2, 3, 4, 5, 6)))
def q_w6_q(spark, d):
    return wl.q_sweep(_f1(spark, d), CFG, [2, 3, 4, 5, 6])


@query(o.NODES)
def q_w7_verify(spark, d):
    return wl.verifier_nodes(_f1(spark, d), CFG)


@query(o.RECURSIVE + o.F1 + "".join(f", {o.appended(t, 2)}, prob{t}" + o.pairs(2, f"_{t}")[4:] for t in (0, 1, 2, 3)) + " " + " UNION ALL ".join(f"SELECT {t} AS times, count(*) AS pairs FROM prob{t} WHERE round(prob, 9) > 0.1" for t in (0, 1, 2, 3)))
def q_w8_length(spark, d):
    return wl.length_sweep(_f1(spark, d), CFG, [0, 1, 2, 3], 2)


@query(f"""{o.RECURSIVE}{o.F1}, {o.segment_instances(2, 3)}, {o.pairs(2)}, lp AS (SELECT r.sid AS rid, s.sid AS sid, sum(r.p * s.p * levenshtein(r.s, s.s)) AS eed FROM world r JOIN world s ON (s.n < r.n OR (s.n = r.n AND s.sid < r.sid)) AND r.n - s.n <= 2 GROUP BY ALL),
ov AS (SELECT DISTINCT b.sid, i, substr(w.s, i, 3) FROM (SELECT *, unnest(range(1, n - 1)) AS i FROM base) b JOIN world w ON w.sid = b.sid)
SELECT 'index_entries' AS measure, count(*) AS value FROM inst UNION ALL SELECT 'overlapping_entries', count(*) FROM ov UNION ALL SELECT 'similar_pairs', count(*) FROM prob WHERE round(prob, 9) > 0.1 UNION ALL SELECT 'eed_pairs', count(*) FROM lp WHERE round(eed, 9) <= 2""")
def q_w9_eed(spark, d):
    return wl.eed_comparison(_f1(spark, d), CFG, 2.0)


@query(UNCERTAIN + f", {_LP} SELECT (SELECT count(*) FROM packed) AS evaluated, (SELECT count(*) FROM lp) AS length_pairs")
def q_w3_evaluated_share(spark, d):
    return wl.evaluated_share(_f1(spark, d), CFG)


#: Fixed values of the worked examples: a certain string and four uncertain ones; and what follows for two windows.
EXAMPLE_R = "GGATCC"
EXAMPLE_S = ["A{(C,0.5),(G,0.5)}A{(C,0.5),(G,0.5)}AC", "AA{(G,0.9),(T,0.1)}G{(C,0.3),(G,0.2),(T,0.5)}C", "G{(A,0.8),(G,0.2)}CT{(A,0.8),(C,0.1),(T,0.1)}C", "{(G,0.8),(T,0.2)}GA{(C,0.3),(G,0.2),(T,0.5)}CT"]


def literal(spark: SparkSession, texts: list[str], strict: bool = True) -> DataFrame:
    rows = spark.createDataFrame(list(enumerate(texts, 1)), "sid long, t string")
    return as_collection(rows.select("sid", us.parse_ustring(F.col("t")).alias("pos")), strict)


@query("""SELECT "window", sid, matched, m, CAST(ub AS DOUBLE) AS ub FROM (VALUES ('shift_k', 2, 1, 3, 0.0), ('shift_k', 3, 2, 3, 0.2), ('shift_k', 4, 2, 3, 0.4), ('position_aware', 3, 2, 3, 0.02), ('position_aware', 4, 2, 3, 0.4), ('position_aware', 2, 1, 3, 0.0)) t("window", sid, matched, m, ub)""")
def q_w10_table1(spark, d):
    r, s = literal(spark, [EXAMPLE_R]), literal(spark, EXAMPLE_S)
    rows = []
    for window in ("shift_k", "position_aware"):
        p = segment_pairs(r, s, JoinConfig(k=1, tau=0.25, q=2, window=window, dependence="independent"), False)
        rows.append(p.select(F.lit(window).alias("window"), F.col("sid").cast("int").alias("sid"), F.col("matched").cast("int").alias("matched"), F.col("m").cast("int").alias("m"), F.round("ub", 9).alias("ub")))
    return rows[0].union(rows[1])


@query("SELECT * FROM (VALUES ('naive_sum', CAST(1.32 AS DOUBLE)), ('exact', CAST(0.68 AS DOUBLE))) t(occurrence, alpha)")
def q_w11_overlap(spark, d):
    """The first segment's alpha in the overlap example: the sum over occurrences is no probability."""
    r, s = literal(spark, ["A{(A,0.8),(C,0.2)}AATT"]), literal(spark, ["A{(A,0.8),(C,0.2)}AGCT"])
    index = qgram.build_index(s, 1, 3).where("x = 1")
    rows = []
    for how in ("naive_sum", "exact"):
        met = qgram.probe_index(qgram.probe_set(r, 1, 3, "shift_k", how), index)
        rows.append(met.agg(F.round(F.sum("part"), 9).alias("alpha")).select(F.lit(how).alias("occurrence"), "alpha"))
    return rows[0].union(rows[1])


@query("SELECT example, rule, CAST(lo AS DOUBLE) AS lo, CAST(hi AS DOUBLE) AS hi, CAST(exact AS DOUBLE) AS exact FROM (VALUES ('a', 'printed', 0.7, 1.0, 0.7), ('a', 'tight', 0.7, 1.0, 0.7), ('b', 'printed', 0.4, 0.9, 0.9), ('b', 'tight', 0.5, 0.9, 0.9)) t(example, rule, lo, hi, exact)")
def q_w12_footnote(spark, d):
    """The two cases that break older bounds (the first string's letters sum to 0.9)."""
    rows = []
    for name, r, s in (("a", "ACC", "A{(C,0.7),(G,0.1),(T,0.1)}"), ("b", "DISC", "DI{(C,0.4),(S,0.5),(R,0.1)}")):
        pair = with_positions(spark.createDataFrame([(1, 1)], "rid long, sid long"), literal(spark, [r]), literal(spark, [s], False))
        for rule in ("printed", "tight"):
            got = cdf_bounds(pair, 1, rule).select("rid", "sid", "lo", "hi").join(verify_pairs(pair, 1), ["rid", "sid"])
            rows.append(got.select(F.lit(name).alias("example"), F.lit(rule).alias("rule"), F.round("lo", 9).alias("lo"), F.round("hi", 9).alias("hi"), F.round("prob", 9).alias("exact")))
    out = rows[0]
    for x in rows[1:]:
        out = out.union(x)
    return out


_CLUSTERS = f"{o.RECURSIVE}{o.F1}, {o.pairs(2)}, e AS (SELECT rid AS a, sid AS b FROM prob WHERE round(prob, 9) > 0.1 UNION ALL SELECT sid, rid FROM prob WHERE round(prob, 9) > 0.1), reach_ AS (SELECT sid AS a, sid AS b FROM base UNION SELECT r.a, e.b FROM reach_ r JOIN e ON e.a = r.b), roots AS (SELECT a AS sid, min(b) AS root FROM reach_ GROUP BY a) "
_LIKELY = "likely AS (SELECT sid, string_agg(c, '' ORDER BY i) AS s FROM (SELECT sid, i, c, row_number() OVER (PARTITION BY sid, i ORDER BY p DESC, c) AS rn FROM u) WHERE rn = 1 GROUP BY sid)"


@query(_CLUSTERS + "SELECT sid, root FROM roots")
def q_clusters(spark, d):
    u = _f1(spark, d)
    return similarity_clusters(u, similarity_self_join(u, CFG))


@query(f"{o.RECURSIVE}{o.F1}, {_LIKELY} SELECT sid, s FROM likely")
def q_most_likely(spark, d):
    return _f1(spark, d).select("sid", us.most_likely_string(F.col("pos")).alias("s"))


@query(_CLUSTERS.rstrip() + f", {_LIKELY} SELECT r.sid, l.s, k.s AS replacement FROM roots r JOIN likely l ON l.sid = r.sid JOIN likely k ON k.sid = r.root")
def q_w13_clean_parts(spark, d):
    u = _f1(spark, d)
    return clean(u, similarity_self_join(u, CFG))


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)}, both_ AS (SELECT rid AS node, sid AS partner, round(prob, 9) AS prob FROM prob WHERE round(prob, 9) > 0.1 UNION ALL SELECT sid, rid, round(prob, 9) FROM prob WHERE round(prob, 9) > 0.1) SELECT node, partner, prob, rank FROM (SELECT *, row_number() OVER (PARTITION BY node ORDER BY prob DESC, partner) AS rank FROM both_) WHERE rank <= 3")
def q_topk_partners(spark, d):
    return top_partners(similarity_self_join(_f1(spark, d), CFG), 3).withColumn("rank", F.col("rank").cast("long"))


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(2)} SELECT base.sid FROM base WHERE sid NOT IN (SELECT rid FROM prob WHERE round(prob, 9) > 0.1 UNION SELECT sid FROM prob WHERE round(prob, 9) > 0.1)")
def q_alone(spark, d):
    """Strings without a partner."""
    u = _f1(spark, d)
    pairs = materialize(similarity_self_join(u, CFG))
    some = pairs.select(F.col("rid").alias("sid")).union(pairs.select("sid"))
    return u.select("sid").join(some, "sid", "left_anti")


@query(f"{o.RECURSIVE}{o.uncertain(o.CUSTOMERS, 0.1, 3)}, {o.pairs(1)} SELECT rid, sid, round(prob, 9) AS prob FROM prob WHERE round(prob, 9) > 0.1")
def q_f3_stress(spark, d):
    """All pairs similar: hot lists."""
    return similarity_self_join(fixture(spark, d, "f3"), JoinConfig(k=1, tau=0.1)).select("rid", "sid", "prob")


@query()
def q_f4_names(spark, d):
    return similarity_self_join(fixture(spark, d, "f4"), CFG).select("rid", "sid", "prob")


@query()
def q_f5_sequences(spark, d):
    return similarity_self_join(fixture(spark, d, "f5"), JoinConfig(k=4, tau=0.01)).select("rid", "sid", "prob")


@query(f"SELECT form, count(*) AS n, CAST(sum(length(p_name)) AS BIGINT) AS letters FROM part, (SELECT unnest(['csv', 'json', 'orc', 'parquet']) AS form) GROUP BY form")
def q_io_formats(spark, d):
    """Written in four formats and read back with a schema."""
    part = spark.read.parquet(f"{d}/part.parquet").select("p_partkey", "p_name")
    root, rows = f"{shared_dir(spark)}/io-{uuid.uuid4().hex}", None
    for form in ("csv", "json", "orc", "parquet"):
        write_any(part, f"{root}/{form}", form)
        got = read_any(spark, f"{root}/{form}", form, "p_partkey long, p_name string")
        row = got.agg(F.count("*").alias("n"), F.sum(F.char_length("p_name")).alias("letters")).select(F.lit(form).alias("form"), "n", "letters")
        rows = row if rows is None else rows.union(row)
    return rows


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, i, c, round(p, 9) AS p FROM u")
def q_io_notation_file(spark, d):
    """A collection written as text in brace notation and read back."""
    path = f"{shared_dir(spark)}/io-{uuid.uuid4().hex}"
    write_notation(_f1(spark, d), path)
    spots = read_notation(spark, path).select("sid", F.posexplode("pos").alias("i", "alts")).select("sid", (F.col("i") + 1).cast("long").alias("i"), F.explode("alts").alias("a"))
    return spots.select("sid", "i", "a.c", F.round("a.p", 9).alias("p"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, i, c, round(p, 9) AS p FROM u")
def q_to_json(spark, d):
    """Exported as JSON and read back."""
    text = _f1(spark, d).select("sid", F.to_json("pos").alias("t"))
    spots = text.select("sid", F.posexplode(F.from_json("t", us.POS)).alias("i", "alts")).select("sid", (F.col("i") + 1).cast("long").alias("i"), F.explode("alts").alias("a"))
    return spots.select("sid", "i", "a.c", F.round("a.p", 9).alias("p"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, n AS len, true AS possible FROM base")
def q_sample_world(spark, d):
    """A random world of each string is one of its worlds."""
    drawn = _f1(spark, d).select("sid", us.sample_world(F.col("pos"), 7).alias("w"), us.match_prob(us.sample_world(F.col("pos"), 7), F.col("pos")).alias("p"))
    return drawn.select("sid", F.char_length("w").cast("long").alias("len"), (F.col("p") > 0).alias("possible"))


@query(UNCERTAIN + f" SELECT rid, sid FROM packed WHERE len(al) >= m - 2 AND {o.safe(2)} > 0.1 - 1e-9")
def q_i1_stored_index(spark, d):
    """Candidates by an index that is stored as a bucketed table, and read by the lengths still in reach."""
    name = f"segments_{uuid.uuid4().hex}"
    u = _f1(spark, d)
    qgram.write_index(qgram.build_index(u, 2, 3), name, 4)
    stored = qgram.expire_lengths(spark.table(name), 3)
    return pruned(segment_pairs(u, u, CFG.but(dependence="safe"), True, stored), CFG).select("rid", "sid")


# --- streams, SQL and notation ------------------------------------------------------------------------------------


@query(f"{o.RECURSIVE}{o.F2}, {o.pairs(2, '2')} SELECT least(rid, sid) AS lo, greatest(rid, sid) AS hi, round(prob, 9) AS prob FROM prob WHERE round(prob, 9) > 0.1")
def q_stream_incremental(spark, d):
    return st.join_by_batches(fixture(spark, d, "f2").select("sid", "len", "pos", "n_unc", "n_worlds"), CFG)


@query("SELECT date_trunc('hour', ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY ALL")
def q_stream_tumbling(spark, d):
    return st.tumbling(spark, d)


@query("SELECT start, count(*) AS n FROM (SELECT unnest(range(time_bucket(INTERVAL 15 MINUTE, ts) - INTERVAL 45 MINUTE, time_bucket(INTERVAL 15 MINUTE, ts) + INTERVAL 1 MINUTE, INTERVAL 15 MINUTE)) AS start FROM events) GROUP BY start")
def q_stream_sliding(spark, d):
    return st.sliding(spark, d)


@query("""SELECT min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS finish, user_id, count(*) AS n FROM (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS k FROM
(SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, k""")
def q_stream_session(spark, d):
    return st.sessions(spark, d)


@query("SELECT DISTINCT event_id FROM events")
def q_stream_dedup(spark, d):
    return st.deduplicated(spark, d)


@query("SELECT a.event_id AS purchase, b.event_id AS click FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts <= a.ts AND b.ts >= a.ts - INTERVAL 1 HOUR WHERE a.event_type = 'purchase' AND b.event_type = 'click'")
def q_stream_interval_join(spark, d):
    return st.interval_join(spark, d)


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, s, round(p, 9) AS p FROM world")
def q_udtf_worlds(spark, d):
    return worlds_by_sql(spark, _f1(spark, d).select("sid", "pos")).select("sid", "s", _r9("p"))


@query("SELECT l_orderkey, round(1 - exp(sum(ln(1 - l_discount))), 9) AS p FROM lineitem GROUP BY l_orderkey")
def q_udaf_at_least(spark, d):
    """Probability that at least one of independent events happens, by the registered aggregate."""
    register_sql(spark)
    return spark.sql("SELECT l_orderkey, round(us_at_least(l_discount, 1), 9) AS p FROM {t} GROUP BY l_orderkey", t=spark.read.parquet(f"{d}/lineitem.parquet"))


@query("SELECT * FROM (VALUES ('AC', CAST(0.35 AS DOUBLE)), ('GG', CAST(0 AS DOUBLE))) t(w, p)")
def q_sql_functions(spark, d):
    register_sql(spark)
    return spark.sql("SELECT w, round(us_match_prob(w, us_parse('{(A,0.5),(T,0.5)}{(C,0.7),(G,0.3)}'), 1), 9) AS p FROM VALUES ('AC'), ('GG') AS t(w)")


@query(f"{o.RECURSIVE}{o.F1}, {o.pairs(1)} SELECT rid, sid, round(prob, 9) AS prob, true AS inside FROM prob")
def q_sql_similar(spark, d):
    """The probability and its bounds by registered SQL functions."""
    register_sql(spark)
    pairs = wl.all_pairs(_f1(spark, d), 1)
    got = spark.sql("SELECT rid, sid, us_similar_prob(r_pos, s_pos, 1) AS prob, us_cdf_bounds(r_pos, s_pos, 1) AS b FROM {pairs}", pairs=pairs)
    return got.where("prob > 0").select("rid", "sid", _r9("prob"), ((F.col("b.lo") <= F.col("prob") + 1e-9) & (F.col("prob") <= F.col("b.hi") + 1e-9)).alias("inside"))


@query(f"{o.RECURSIVE}{o.F1} SELECT sid, n AS len, count(DISTINCT CASE WHEN p < 1 THEN i END) AS n_unc FROM base JOIN u USING (sid) GROUP BY sid, n")
def q_notation_round_trip(spark, d):
    """Written in brace notation and read again."""
    again = as_collection(_f1(spark, d).select("sid", us.parse_ustring(us.format_ustring(F.col("pos"))).alias("pos")))
    return again.select("sid", F.col("len").cast("long").alias("len"), F.col("n_unc").cast("long").alias("n_unc"))


for _name, (_run, _sql) in RELATIONAL.items():
    query(_sql, _name)(_run)
