"""Golden values and soundness of the bounds, against enumeration of worlds."""

import itertools
import random

import numpy as np
from pyspark.sql import functions as F

from hazejoin.functions import bounds as b
from hazejoin.functions import frequency as fr
from hazejoin.functions import ustring as us
from hazejoin.operators.cdf import brackets, dense
from hazejoin.operators.qgram import _union_exact, _union_printed
from hazejoin.operators.verify import Trie, _by_rows, by_merging, by_trie
from hazejoin.plans.join import segment_pairs
from hazejoin.plans.config import JoinConfig


def lev(a, b_):
    row = list(range(len(b_) + 1))
    for i, x in enumerate(a, 1):
        new = [i]
        for j, y in enumerate(b_, 1):
            new.append(min(row[j] + 1, new[-1] + 1, row[j - 1] + (x != y)))
        row = new
    return row[-1]


def ustring(rng, n, letters="AB", unsure=0.4):
    out = []
    for _ in range(n):
        if rng.random() < unsure:
            p = rng.choice([0.1, 0.3, 0.5, 0.8])
            x, y = rng.sample(letters, 2)
            out.append([{"c": x, "p": p}, {"c": y, "p": 1 - p}])
        else:
            out.append([{"c": rng.choice(letters), "p": 1.0}])
    return out


def worlds(pos):
    for combo in itertools.product(*pos):
        yield "".join(a["c"] for a in combo), float(np.prod([a["p"] for a in combo])) if combo else 1.0


def exact(r, s, k):
    return sum(p * q for x, p in worlds(r) for y, q in worlds(s) if lev(x, y) <= k)


def test_verifiers_and_brackets_hold_the_exact_probability():
    rng = random.Random(7)
    for _ in range(250):
        r, s = ustring(rng, rng.randint(0, 6)), ustring(rng, rng.randint(0, 6))
        k = rng.randint(0, 3)
        want = exact(r, s, k)
        trie = Trie(r)
        full, lazy, merged, rows = by_trie(trie, s, k, False), by_trie(trie, s, k, True), by_merging(trie, s, k), _by_rows(r, s, k)
        for got in (full, lazy, merged, rows):
            assert abs(got[0] - want) < 1e-9
        assert lazy[1] <= full[1]
        if r and s:
            letters = {"A": 0, "B": 1}
            for tight in (True, False):
                lo, hi = brackets(dense([r], letters), dense([s], letters), k, tight)
                assert lo[0] <= want + 1e-9 and want <= hi[0] + 1e-9


def test_occurrence_rules():
    half = [{"c": "A", "p": 0.5}, {"c": "B", "p": 0.5}]
    sure = [{"c": "A", "p": 1.0}]
    pos = [half, sure, sure, half]
    assert abs(_union_exact("AAA", [0, 1], pos) - 0.75) < 1e-12
    assert abs(_union_printed("AAA", [0, 1], pos)) < 1e-12  # the published rule takes too much away
    rng = random.Random(3)
    for _ in range(200):
        pos = ustring(rng, 6)
        w = "".join(rng.choice("AB") for _ in range(rng.randint(1, 3)))
        starts = sorted(rng.sample(range(0, 6 - len(w) + 1), rng.randint(1, min(3, 7 - len(w)))))
        want = sum(p for s, p in worlds(pos) if any(s[i : i + len(w)] == w for i in starts))
        assert abs(_union_exact(w, starts, pos) - want) < 1e-9


def test_event_bounds(spark):
    rows = [([1.0, 0.0, 0.2], 2), ([0.8, 0.5, 0.0], 2), ([0.5, 0.5, 0.1], 1), ([], 1), ([0.3], 0)]
    df = spark.createDataFrame(rows, "a array<double>, need int")
    got = df.select(F.round(b.at_least(F.col("a"), F.col("need")), 9).alias("i"), F.round(b.at_least_any_dependence(F.col("a"), F.col("need")), 9).alias("s")).collect()
    assert [r["i"] for r in got] == [0.2, 0.4, 0.775, 0.0, 1.0]
    assert got[2]["s"] == 1.0 and all(r["s"] >= r["i"] - 1e-9 for r in got)


def test_layout_and_short_strings(spark):
    df = spark.range(0, 12).select(F.col("id").cast("int").alias("n"))
    for r in df.select("n", b.segment_layout(F.col("n"), 2, 3).alias("g")).collect():
        if r["n"] < 3:
            assert r["g"] is None
        else:
            sizes = [x["size"] for x in r["g"]]
            assert sum(sizes) == r["n"] and max(sizes) - min(sizes) <= 1 and sizes == sorted(sizes)


def collection(spark, strings):
    from hazejoin.operators.collections import as_collection

    return as_collection(spark.createDataFrame(list(enumerate(strings, 1)), f"sid long, pos {us.POS}"))


def test_segment_bound_is_sound(spark):
    rng = random.Random(11)
    strings = [ustring(rng, rng.randint(3, 7)) for _ in range(40)]
    u = collection(spark, strings)
    for window in b.WINDOWS:
        got = {(r["rid"], r["sid"]): r["ub"] for r in segment_pairs(u, u, JoinConfig(k=2, tau=0.1, q=2, window=window), True).collect()}
        for (i, r), (j, s) in itertools.permutations(enumerate(strings, 1), 2):
            if (len(s), j) < (len(r), i) and len(r) - len(s) <= 2:
                assert exact(r, s, 2) <= got.get((i, j), 0.0) + 1e-9


def test_frequency_bounds(spark):
    rng = random.Random(5)
    pairs = [(ustring(rng, rng.randint(1, 5)), ustring(rng, rng.randint(1, 5))) for _ in range(40)]
    df = spark.createDataFrame([(i, r, s) for i, (r, s) in enumerate(pairs)], f"i int, r {us.POS}, s {us.POS}")
    p = df.select("i", F.size("r").alias("n"), F.size("s").alias("m"), fr.freq_profile(F.col("r")).alias("a"), fr.freq_profile(F.col("s")).alias("c"))
    for row in p.select("i", fr.freq_lower_bound(F.col("a"), F.col("c")).alias("low"), fr.expected_gap(F.col("a"), F.col("c")).alias("x"), fr.expected_gap(F.col("a"), F.col("c"), "direct").alias("y"), fr.freq_upper_bound(F.col("a"), F.col("c"), F.col("n"), F.col("m"), 1).alias("ub")).collect():
        r, s = pairs[row["i"]]
        assert abs(row["x"] - row["y"]) < 1e-9
        assert exact(r, s, 1) <= row["ub"] + 1e-9
        assert all(lev(x, y) >= row["low"] for x, _ in worlds(r) for y, _ in worlds(s))


def test_notation(spark):
    df = spark.createDataFrame([("A{(C,0.5),(G,0.5)}T",), ("",)], "t string").select(us.parse_ustring(F.col("t")).alias("pos"))
    rows = df.select(us.format_ustring(F.col("pos")).alias("t"), us.is_valid(F.col("pos")).alias("ok"), us.world_count(F.col("pos")).alias("n")).collect()
    assert [(r["t"], r["ok"], r["n"]) for r in rows] == [("A{(C,0.5),(G,0.5)}T", True, 2.0), ("", True, 1.0)]
