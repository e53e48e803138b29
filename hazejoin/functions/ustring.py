"""Character-level uncertain strings as a column: ARRAY<ARRAY<STRUCT<c, p>>>, one inner array a position, sorted by letter."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column
from pyspark.sql import functions as F

POS = "array<array<struct<c:string,p:double>>>"
USTRING = f"sid long, len int, pos {POS}, n_unc int, n_worlds double"


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body(value)``, with ``value`` evaluated once for the row also where lambdas use it."""
    return F.transform(F.array(value), body)[0]


def alternative(c: Column, p: Column) -> Column:
    return F.struct(c.alias("c"), p.cast("double").alias("p"))


def lift_string(s: Column) -> Column:
    """A certain string as an uncertain one: a single alternative a position. Empty: no position; null: null."""
    letters = F.transform(F.sequence(F.lit(1), F.char_length(s)), lambda i: F.array(alternative(F.substring(s, i, F.lit(1)), F.lit(1.0))))
    return F.when(F.char_length(s) > 0, letters).when(s.isNotNull(), F.array().cast(POS))


def parse_ustring(text: Column) -> Column:
    """Read the notation A{(C,0.5),(G,0.5)}T; alternatives are sorted by letter."""
    parts = F.regexp_extract_all(text, F.lit(r"\{[^}]*\}|[^{}]"), F.lit(0))

    def position(part: Column) -> Column:
        letters = F.regexp_extract_all(part, F.lit(r"\(\s*(.)\s*,\s*([0-9.eE+-]+)\s*\)"), F.lit(1))
        shares = F.regexp_extract_all(part, F.lit(r"\(\s*(.)\s*,\s*([0-9.eE+-]+)\s*\)"), F.lit(2))
        several = F.array_sort(F.zip_with(letters, shares, lambda c, p: alternative(c, p)))
        return F.when(F.char_length(part) > 1, several).otherwise(F.array(alternative(part, F.lit(1.0))))

    return F.transform(parts, position)


def format_ustring(pos: Column) -> Column:
    """The notation that parse_ustring reads."""
    several = lambda alts: F.concat(F.lit("{"), F.array_join(F.transform(alts, lambda a: F.concat(F.lit("("), a["c"], F.lit(","), a["p"].cast("string"), F.lit(")"))), ","), F.lit("}"))
    return F.array_join(F.transform(pos, lambda alts: F.when(F.size(alts) == 1, alts[0]["c"]).otherwise(several(alts))), "")


def is_valid(pos: Column, strict: bool = True) -> Column:
    """Whether each position has distinct letters with probabilities in (0, 1] that sum to 1 (not strict: to at most 1)."""

    def good(alts: Column) -> Column:
        total = F.aggregate(alts, F.lit(0.0), lambda a, x: a + x["p"])
        sums = F.abs(total - 1) < 1e-9 if strict else total < 1 + 1e-9
        distinct = F.size(F.array_distinct(F.transform(alts, lambda x: x["c"]))) == F.size(alts)
        return (F.size(alts) > 0) & sums & distinct & F.forall(alts, lambda x: (x["p"] > 0) & (x["p"] <= 1))

    return pos.isNotNull() & F.forall(pos, good)


def length(pos: Column) -> Column:
    return F.size(pos)


def uncertain_positions(pos: Column) -> Column:
    return F.size(F.filter(pos, lambda alts: F.size(alts) > 1))


def world_count(pos: Column) -> Column:
    """Number of possible worlds, as a double (it grows exponentially)."""
    return F.aggregate(pos, F.lit(1.0), lambda n, alts: n * F.size(alts))


def worlds(pos: Column) -> Column:
    """All instances with their probabilities: array of (s, p). Exponential: guard it by world_count."""
    start = F.array(F.struct(F.lit("").alias("s"), F.lit(1.0).alias("p")))

    def longer(got: Column, alts: Column) -> Column:
        return F.flatten(F.transform(got, lambda w: F.transform(alts, lambda a: F.struct(F.concat(w["s"], a["c"]).alias("s"), (w["p"] * a["p"]).alias("p")))))

    return F.aggregate(pos, start, longer)


def letter_prob(pos: Column, at: Column, c: Column) -> Column:
    """Probability of letter ``c`` at 1-based place ``at``; 0 outside."""
    return F.aggregate(F.filter(F.get(pos, at - 1), lambda a: a["c"] == c), F.lit(0.0), lambda t, a: t + a["p"])


def match_prob(w: Column, pos: Column, start: Column | int = 1) -> Column:
    """Probability that the certain string ``w`` stands at ``start``: 0 where it doesn't fit."""
    start = F.lit(start) if isinstance(start, int) else start
    n = F.char_length(w)
    inside = (start >= 1) & (start + n - 1 <= F.size(pos))
    product = F.aggregate(F.sequence(F.lit(1), n), F.lit(1.0), lambda p, i: p * F.coalesce(letter_prob(pos, start + i - 1, F.substring(w, i, F.lit(1))), F.lit(0.0)))
    return F.when(n == 0, F.lit(1.0)).when(inside, product).otherwise(F.lit(0.0))


def agreement(a: Column, b: Column) -> Column:
    """Probability that two independent positions have the same letter."""
    return F.aggregate(a, F.lit(0.0), lambda t, x: t + x["p"] * F.aggregate(F.filter(b, lambda y: y["c"] == x["c"]), F.lit(0.0), lambda u, y: u + y["p"]))


def match_prob_uu(a: Column, b: Column) -> Column:
    """Probability that two independent uncertain strings are equal; 0 where lengths differ."""
    both = F.zip_with(a, b, lambda x, y: agreement(x, y))
    return F.when(F.size(a) == F.size(b), F.aggregate(both, F.lit(1.0), lambda p, x: p * x)).otherwise(F.lit(0.0))


def most_likely_string(pos: Column) -> Column:
    """The likeliest letter at each position, the first of equally likely ones."""
    best = lambda alts: F.array_max(F.transform(alts, lambda a, i: F.struct(a["p"].alias("p"), (-i).alias("i"), a["c"].alias("c"))))["c"]
    return F.array_join(F.transform(pos, best), "")


def self_append(pos: Column, times: int, max_unc: int | None = None) -> Column:
    """The string followed by itself ``times`` times; of its uncertain positions the first ``max_unc`` stay so, the others take their likeliest letter."""
    long = F.flatten(F.array_repeat(pos, times + 1))
    if max_unc is None:
        return long
    rank = F.transform(long, lambda alts, i: F.size(F.filter(F.slice(long, 1, i + 1), lambda a: F.size(a) > 1)))
    fixed = lambda alts: F.array(alternative(most_likely_string(F.array(alts)), F.lit(1.0)))
    return F.zip_with(long, rank, lambda alts, r: F.when((F.size(alts) > 1) & (r > max_unc), fixed(alts)).otherwise(alts))


def sample_world(pos: Column, seed: int) -> Column:
    """One random world: letter by letter, from a draw hashed from the seed, the string and the place."""
    draw = lambda i: F.pmod(F.xxhash64(F.lit(seed), i, F.to_json(pos)), F.lit(1 << 52)) / F.lit(float(1 << 52))

    def pick(alts: Column, i: Column) -> Column:
        run = F.transform(alts, lambda a, j: F.struct(F.aggregate(F.slice(alts, 1, j + 1), F.lit(0.0), lambda t, x: t + x["p"]).alias("upto"), a["c"].alias("c")))
        return F.coalesce(F.get(F.filter(run, lambda r: r["upto"] > draw(i)), F.lit(0))["c"], F.get(alts, F.size(alts) - 1)["c"])

    return F.array_join(F.transform(pos, pick), "")
