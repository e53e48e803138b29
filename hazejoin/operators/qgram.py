"""Segment filtering: the inverted index, probe sets with equivalent probabilities, and candidate pairs with bounds."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions import bounds as b
from ..functions import ustring as us
from .collections import segment_instances

OCCURRENCES = ("exact", "printed", "naive_sum")


def build_index(strings: DataFrame, k: int, q: int, *carried: str) -> DataFrame:
    """(len, x, w, sid, p): under each length, segment number and instance the strings that hold it there; ``carried`` columns come along."""
    return segment_instances(strings, k, q, *carried).select("len", "x", "w", "sid", "p", *carried)


def write_index(index: DataFrame, name: str, buckets: int = 64) -> None:
    """Store an index as a table by length, bucketed and sorted by (x, w): probing it doesn't move it again."""
    index.write.mode("overwrite").partitionBy("len").bucketBy(buckets, "x", "w").sortBy("x", "w", "sid").saveAsTable(name)


def expire_lengths(index: DataFrame, below: int) -> DataFrame:
    """The index without the lengths that no later (longer) string can reach; on a stored one whole partitions drop out."""
    return index.where(F.col("len") >= below)


def index_footprint(index: DataFrame, k: int) -> DataFrame:
    """Per length: entries, bytes (an entry is its instance and 12 bytes), bytes in the window len - k .. len, and all bytes."""
    by = index.groupBy("len").agg(F.count("*").alias("entries"), F.sum(F.octet_length("w") + F.lit(12)).cast("long").alias("bytes"))
    recent = Window.orderBy("len").rangeBetween(-k, 0)  # one row a length
    everyone = Window.orderBy("len").rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    return by.select("len", "entries", "bytes", F.sum("bytes").over(recent).cast("long").alias("window_bytes"), F.sum("bytes").over(everyone).cast("long").alias("total_bytes"))


def _starts(r_len: Column, l: Column, g: Column, k: int, window: str) -> Column:
    return b.window_starts(g["start"], g["size"], r_len, l, k, window)


def probe_windows(strings: DataFrame, k: int, q: int, window: str = "position_aware", longer: bool = False, lists: DataFrame | None = None, carried: tuple[str, ...] = ()) -> DataFrame:
    """(rid, l, x, size, start): where each string looks for each segment of each reachable length.

    Lengths run from len - k to len, with ``longer`` to len + k; with ``lists`` only those that it has. ``carried`` columns come along.
    """
    reach = strings.select(F.col("sid").alias("rid"), F.col("len").alias("r_len"), "pos", F.explode(F.sequence(F.greatest(F.col("len") - k, F.lit(k + 1)), F.greatest(F.col("len") + (k if longer else 0), F.lit(k + 1)))).alias("l"), *(F.col(c).alias(f"c_{c}") for c in carried))
    reach = reach.where(F.abs(F.col("l") - F.col("r_len")) <= k)
    if lists is not None:
        reach = reach.join(F.broadcast(lists.select("l").distinct()), "l", "left_semi")  # a row a length
    out = [F.col(f"c_{c}").alias(c) for c in carried]
    parts = reach.select("rid", "r_len", "pos", "l", F.explode(b.segment_layout(F.col("l"), k, q)).alias("g"), *(f"c_{c}" for c in carried))
    return parts.select("rid", "pos", "l", F.col("g.x").alias("x"), F.col("g.size").alias("size"), _starts(F.col("r_len"), F.col("l"), F.col("g"), k, window).alias("starts"), *out)


def _union_exact(w: str, starts: list[int], pos: list) -> float:
    """P(w stands at one of ``starts``, offsets into ``pos``): a prefix automaton with an absorbing hit, over the positions."""
    n, ends = len(w), {s + len(w) for s in starts}
    fail = [0] * (n + 1)
    for i in range(1, n):
        j = fail[i]
        while j and w[i] != w[j]:
            j = fail[j]
        fail[i + 1] = j + 1 if w[i] == w[j] else 0
    state, hit = {0: 1.0}, 0.0
    for at, alts in enumerate(pos, 1):
        new: dict[int, float] = {}
        for j, mass in state.items():
            for alt in alts:
                i = fail[j] if j == n else j
                while i and w[i] != alt["c"]:
                    i = fail[i]
                i += w[i] == alt["c"]
                if i == n and at in ends:
                    hit += mass * alt["p"]
                else:
                    new[i] = new.get(i, 0.0) + mass * alt["p"]
        state = new
    return hit


def _prob(w: str, pos: list, at: int) -> float:
    out = 1.0
    for c, alts in zip(w, pos[at : at + len(w)], strict=True):
        out *= sum(a["p"] for a in alts if a["c"] == c)
    return out


def _union_printed(w: str, starts: list[int], pos: list) -> float:
    """The published two-step rule: add occurrences up within a run of overlaps, less the overlap's own probability where w borders itself there; then join the runs as independent."""
    n, miss, run, last = len(w), 1.0, 0.0, None
    for s in starts:
        p = _prob(w, pos, s)
        if last is None or s - last >= n:
            miss *= 1 - run
            run = p
        else:
            overlap = n - (s - last)
            run += p - (_prob(w[:overlap], pos, s) if w[:overlap] == w[n - overlap :] else 0.0)
        last = s
    return 1 - miss * (1 - run)


def _hard_udf(rule: str):
    work = {"exact": _union_exact, "printed": _union_printed}[rule]

    @F.arrow_udf("double")
    def union(parts: Iterator[tuple[pa.Array, pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for w, starts, pos in parts:
            yield pa.array([None if x is None else work(a, s, x) for a, s, x in zip(w.to_pylist(), starts.to_pylist(), pos.to_pylist(), strict=True)], pa.float64())

    return union


def probe_set(strings: DataFrame, k: int, q: int, window: str = "position_aware", occurrence: str = "exact", longer: bool = False, lists: DataFrame | None = None, carried: tuple[str, ...] = ()) -> DataFrame:
    """(rid, l, x, w, pr): the distinct instances that a string looks up, with the probability that one stands in the window.

    Everything happens within a string's own row, so nothing is shuffled. Occurrences that don't overlap join as
    independent events; overlapping ones go to an Arrow kernel, all others stay in the JVM. With ``lists``, an index,
    only instances that it holds are kept. ``carried`` columns of the strings come along.
    """
    if occurrence not in OCCURRENCES:
        raise ValueError(f"occurrence must be one of {OCCURRENCES}")
    if lists is not None:
        lists = lists.select(F.col("len").alias("l"), "x", "w").distinct()
    if occurrence == "exact":  # what a certain string holds is there with probability 1
        certain = F.forall("pos", lambda a: (F.size(a) == 1) & (a[0]["p"] == 1))
        sure = probe_windows(strings.where(certain), k, q, window, longer, lists, carried).select("rid", "l", "x", "size", "starts", F.array_join(F.transform("pos", lambda a: a[0]["c"]), "").alias("s"), *carried)
        plain = sure.select("rid", "l", "x", *carried, F.explode(F.array_distinct(F.transform("starts", lambda i: F.substring("s", i, F.col("size"))))).alias("w"))
        plain = plain.join(lists, ["l", "x", "w"], "left_semi") if lists is not None else plain
        strings = strings.where(~certain)
    spots = probe_windows(strings, k, q, window, longer, lists, carried).where(F.size("starts") > 0)
    listed = F.flatten(F.transform("starts", lambda s: F.transform(us.worlds(F.slice("pos", s, F.col("size"))), lambda w: F.struct(w["s"].alias("w"), s.alias("start"), w["p"].alias("p")))))
    found = spots.select("rid", "l", "x", "size", "pos", listed.alias("seen"), *carried)
    kinds = F.transform(F.array_distinct(F.transform("seen", lambda o: o["w"])), lambda w: F.struct(w.alias("w"), F.filter("seen", lambda o: o["w"] == w).alias("at")))
    one = found.select("rid", "l", "x", "size", "pos", F.explode(kinds).alias("o"), *carried).select("rid", "l", "x", "size", "pos", "o.w", "o.at", *carried)
    if lists is not None:
        one = one.join(lists, ["l", "x", "w"], "left_semi")
    apart = F.lit(1.0) - F.aggregate("at", F.lit(1.0), lambda m, o: m * (1 - o["p"]))
    if occurrence == "naive_sum":
        return one.select("rid", "l", "x", "w", F.aggregate("at", F.lit(0.0), lambda t, o: t + o["p"]).alias("pr"), *carried)
    first, last = F.col("at")[0]["start"], F.get("at", F.size("at") - 1)["start"]
    gaps = F.transform(F.sequence(F.lit(1), F.size("at") - 1), lambda i: F.get("at", i)["start"] - F.get("at", i - 1)["start"])
    meets = F.when(F.size("at") > 1, F.array_min(gaps) < F.col("size")).otherwise(F.lit(False))
    slice_ = F.when(meets, F.slice("pos", first, last + F.col("size") - first))
    offsets = F.transform("at", lambda o: o["start"] - first)
    got = one.select("rid", "l", "x", "w", apart.alias("apart"), _hard_udf(occurrence)("w", offsets, slice_).alias("hard"), *carried)
    got = got.select("rid", "l", "x", "w", F.coalesce("hard", "apart").alias("pr"), *carried)
    return plain.select("rid", "l", "x", "w", F.lit(1.0).alias("pr"), *carried).union(got) if occurrence == "exact" else got


def probe_index(probes: DataFrame, index: DataFrame, self_join: bool = False, traits: tuple[str, ...] = (), also: Column | None = None) -> DataFrame:
    """(rid, sid, x, part): per pair, segment and instance the probability that both hold it; with s_len, and the probes' columns ``traits``.

    ``self_join`` keeps the pairs where (s length, sid) is below (r length, rid); it needs r_len with the probes.
    What later steps ask of a pair's lengths thus comes along, and no join by pair is needed for it. ``also`` is a further
    condition on columns of both sides. A self join's sides are many times the file that they are listed from, which is
    what the planner goes by: it must not collect one.
    """
    left = probes.hint("merge") if self_join else probes
    met = left.join(index, (left["l"] == index["len"]) & (left["x"] == index["x"]) & (left["w"] == index["w"]))
    if self_join:
        met = met.where("l < r_len or (l = r_len and sid < rid)")
    if also is not None:
        met = met.where(also)
    return met.select("rid", "sid", left["x"].alias("x"), (F.col("pr") * F.col("p")).alias("part"), F.col("l").alias("s_len"), *traits)


def pair_alphas(met: DataFrame, *traits: str) -> DataFrame:
    """(rid, sid, traits, alphas): per pair its matched segments' probabilities (x, alpha); one shuffle, by pair. Traits are the same in all of a pair's rows."""
    packed = met.groupBy("rid", "sid", *traits).agg(F.collect_list(F.struct("x", "part")).alias("parts"))
    xs = F.array_sort(F.array_distinct(F.transform("parts", lambda o: o["x"])))
    total = lambda x: F.least(F.lit(1.0), F.aggregate(F.array_sort(F.filter("parts", lambda o: o["x"] == x)), F.lit(0.0), lambda t, o: t + o["part"]))
    return packed.select("rid", "sid", *traits, F.transform(xs, lambda x: F.struct(x.alias("x"), total(x).alias("alpha"))).alias("alphas"))


def segment_alpha(met: DataFrame) -> DataFrame:
    """(rid, sid, x, alpha)."""
    return pair_alphas(met).select("rid", "sid", F.explode("alphas").alias("a")).select("rid", "sid", "a.x", "a.alpha")


def bounded(pairs: DataFrame, k: int, q: int, dependence: str = "safe") -> DataFrame:
    """Pairs (rid, sid, alphas, s_len) with m, matched, and ub, a bound on the probability of being similar.

    ``independent`` takes the segments' events as independent (sound where R is certain); ``safe`` takes no such
    liberty; ``auto`` chooses by n_unc of R, a column r_unc.
    """
    m = b.segment_count(F.col("s_len"), k, q)
    values = F.transform("alphas", lambda a: a["alpha"])
    need = m - k
    free, any_ = b.at_least(values, need), b.at_least_any_dependence(values, need)
    ub = {"independent": free, "safe": any_, "auto": F.when(F.col("r_unc") == 0, free).otherwise(any_) if "r_unc" in pairs.columns else any_}[dependence]
    return pairs.withColumns({"m": m.cast("int"), "matched": F.size("alphas"), "ub": ub})
