"""Letter frequencies of uncertain strings: profiles, frequency distance, expected gaps and the bounds from them.

A profile is a map from letters to (cert, tot, s1, s2, s3, s4): counts of sure and of possible places, the distribution
of the count over cert (s1), its upper tail (s2), the upper tail's weighted sum (s3) and the lower one's (s4).
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

from .bounds import count_distribution
from .ustring import let

PROFILE = "map<string,struct<cert:int,tot:int,s1:array<double>,s2:array<double>,s3:array<double>,s4:array<double>>>"


def freq_vector(s: Column) -> Column:
    """Counts of the letters of a certain string, as a map."""
    letters = F.filter(F.split(s, ""), lambda c: c != "")
    return F.map_from_entries(F.transform(F.array_sort(F.array_distinct(letters)), lambda c: F.struct(c, F.size(F.filter(letters, lambda d: d == c)))))


def freq_distance(a: Column, b: Column) -> Column:
    """The larger of the summed surpluses and deficits of two frequency vectors; at most the edit distance."""
    keys = F.array_union(F.map_keys(a), F.map_keys(b))
    gap = lambda x, y: F.aggregate(keys, F.lit(0), lambda t, c: t + F.greatest(F.coalesce(F.try_element_at(x, c), F.lit(0)) - F.coalesce(F.try_element_at(y, c), F.lit(0)), F.lit(0)))
    return F.greatest(gap(a, b), gap(b, a))


def count_pmf(ps: Column) -> Column:
    """Distribution of how many of the uncertain places hold the letter."""
    return count_distribution(ps)


def _tails(s1: Column) -> Column:
    n = F.size(s1)
    at = F.sequence(F.lit(0), n - 1)
    tail = lambda x, weight: F.aggregate(F.sequence(F.lit(0), n - 1), F.lit(0.0), lambda t, y: t + weight(y) * F.get(s1, y))
    s2 = F.transform(at, lambda x: tail(x, lambda y: F.when(y >= x, 1.0).otherwise(0.0)))
    s3 = F.transform(at, lambda x: tail(x, lambda y: F.when(y >= x, (y - x + 1).cast("double")).otherwise(0.0)))
    s4 = F.transform(at, lambda x: tail(x, lambda y: F.when(y <= x, (x - y).cast("double")).otherwise(0.0)))
    return F.struct(s1.alias("s1"), s2.alias("s2"), s3.alias("s3"), s4.alias("s4"))


def freq_profile(pos: Column) -> Column:
    """The profile of an uncertain string."""
    letters = F.array_sort(F.array_distinct(F.flatten(F.transform(pos, lambda alts: F.transform(alts, lambda a: a["c"])))))

    def one(c: Column) -> Column:
        ps = F.flatten(F.transform(pos, lambda alts: F.transform(F.filter(alts, lambda a: a["c"] == c), lambda a: a["p"])))

        def made(own: Column) -> Column:
            unsure = F.filter(own, lambda p: p < 1)
            t = let(count_pmf(unsure), _tails)
            return F.struct(c, F.struct((F.size(own) - F.size(unsure)).cast("int").alias("cert"), F.size(own).cast("int").alias("tot"), t["s1"].alias("s1"), t["s2"].alias("s2"), t["s3"].alias("s3"), t["s4"].alias("s4")))

        return let(ps, made)

    return F.map_from_entries(F.transform(letters, one))


def _by_letter(pos: Column, made) -> Column:
    """A map from each letter of an uncertain string to ``made``(probabilities of its places)."""
    letters = F.array_sort(F.array_distinct(F.flatten(F.transform(pos, lambda alts: F.transform(alts, lambda a: a["c"])))))
    ps = lambda c: F.flatten(F.transform(pos, lambda alts: F.transform(F.filter(alts, lambda a: a["c"] == c), lambda a: a["p"])))
    return F.map_from_entries(F.transform(letters, lambda c: F.struct(c, let(ps(c), made))))


def letter_places(pos: Column) -> Column:
    """The counts of a profile alone: what the lower bound takes."""
    return _by_letter(pos, lambda own: F.struct(F.size(F.filter(own, lambda p: p == 1)).cast("int").alias("cert"), F.size(own).cast("int").alias("tot")))


def slim_profile(pos: Column) -> Column:
    """A profile without the arrays that the expected gap doesn't look up: cert, tot, s1, s3."""

    def made(own: Column) -> Column:
        unsure = F.filter(own, lambda p: p < 1)
        # s3 from its end: each entry is the one after it plus the mass from its own place on
        run = lambda s1: F.aggregate(F.reverse(s1), F.struct(F.lit(0.0).alias("mass"), F.lit(0.0).alias("sum"), F.array().cast("array<double>").alias("got")), lambda t, v: F.struct((t["mass"] + v).alias("mass"), (t["sum"] + t["mass"] + v).alias("sum"), F.concat(F.array(t["sum"] + t["mass"] + v), t["got"]).alias("got")), lambda t: t["got"])
        both = lambda s1: F.struct((F.size(own) - F.size(unsure)).cast("int").alias("cert"), F.size(own).cast("int").alias("tot"), s1.alias("s1"), run(s1).alias("s3"))
        return let(count_pmf(unsure), both)

    return _by_letter(pos, made)


def _letters(a: Column, b: Column) -> Column:
    return F.array_union(F.map_keys(a), F.map_keys(b))


def _of(profile: Column, c: Column) -> dict[str, Column]:
    """The fields of a letter's entry, those of a letter that never occurs where it has none."""
    got = F.try_element_at(profile, c)
    one = F.array(F.lit(1.0))
    return {"cert": F.coalesce(got["cert"], F.lit(0)), "tot": F.coalesce(got["tot"], F.lit(0)), "s1": F.coalesce(got["s1"], one), "s3": F.coalesce(got["s3"], one)}


def freq_lower_bound(r: Column, s: Column) -> Column:
    """The frequency distance is at least this in every pair of worlds."""
    places = lambda x, c, field: F.coalesce(F.try_element_at(x, c)[field], F.lit(0))
    side = lambda a, b: F.aggregate(F.map_keys(a), F.lit(0), lambda t, c: t + F.greatest(places(a, c, "cert") - places(b, c, "tot"), F.lit(0)))
    return F.greatest(side(r, s), side(s, r))


def mean_count(x: Column) -> Column:
    return x["cert"] + F.get(x["s3"], F.lit(0)) - 1


def gap_arrays(x: Column, y: Column) -> Column:
    """E[(Y - X)+] for one letter in O(uncertain places of X): below Y's sure count the mean gap, inside a look-up in s3."""

    def above(v: Column) -> Column:
        return F.when(v < y["cert"], mean_count(y) - v).when(v < y["tot"], F.get(y["s3"], v - y["cert"] + 1)).otherwise(F.lit(0.0))

    return F.aggregate(F.transform(x["s1"], lambda p, i: p * above(x["cert"] + i)), F.lit(0.0), lambda t, v: t + v)


def gap_direct(x: Column, y: Column) -> Column:
    """E[(Y - X)+] for one letter by the double sum."""
    row = lambda p, i: F.aggregate(F.transform(y["s1"], lambda r, j: p * r * F.greatest(y["cert"] + j - x["cert"] - i, F.lit(0))), F.lit(0.0), lambda t, v: t + v)
    return F.aggregate(F.transform(x["s1"], row), F.lit(0.0), lambda t, v: t + v)


def expected_gap(r: Column, s: Column, mode: str = "arrays") -> Column:
    """E of the summed deficits of R against S, (S - R)+ over all letters."""
    one = {"arrays": gap_arrays, "direct": gap_direct}[mode]
    return F.aggregate(F.transform(_letters(r, s), lambda c: one(_of(r, c), _of(s, c))), F.lit(0.0), lambda t, v: t + v)


def expected_distance_floor(r: Column, s: Column, r_len: Column, s_len: Column) -> Column:
    """A: the expected frequency distance, at most the expected edit distance."""
    deficit = expected_gap(r, s)
    return let(deficit, lambda n: (F.abs(r_len - s_len) + 2 * n + r_len - s_len) / 2)


def freq_upper_bound(r: Column, s: Column, r_len: Column, s_len: Column, k: int) -> Column:
    """One-sided Chebyshev bound on P(frequency distance <= k); 1 wherever the expected distance is not over k (by more than rounding).

    The surplus follows from the deficit: their expectations differ by the lengths' difference.
    """

    def bound(deficit: Column) -> Column:
        gap, surplus = F.abs(r_len - s_len), deficit + r_len - s_len
        a = (gap + surplus + deficit) / 2
        b2 = F.greatest(F.lit(0.0), gap * gap / 2 + gap * (surplus + deficit) / 2 + F.least(r_len * deficit, s_len * surplus) - a * a)
        return F.when(a <= k + 1e-9, F.lit(1.0)).otherwise(b2 / (b2 + (a - k) * (a - k)))

    return let(expected_gap(r, s), bound)


def _bits(letters: str, c: str) -> Column:
    """Of 32 groups of letters, which occur once (low half) and twice (high half) in an array."""
    bit = f"shiftleft(1L, pmod(ascii({c}), 32))"
    return F.expr(f"aggregate({letters}, 0L, (t, a) -> t | {bit} | shiftleft(t & {bit}, 32))")


def sure_bits(pos: str) -> Column:
    """The groups that every world of a string has. A group and a number that one string surely has and another can't is one edit at least."""
    return _bits(f"filter({pos}, a -> size(a) = 1)", "a[0].c")


def open_bits(pos: str) -> Column:
    """The groups that some world of a string may have."""
    return _bits(f"flatten({pos})", "a.c")
