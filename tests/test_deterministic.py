"""The certain segment join against all pairs, and where it compares."""

import random

import pytest

from hazejoin.plans.deterministic import det_candidates, det_join


def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        last, row[0] = row[0], i
        for j, y in enumerate(b, 1):
            last, row[j] = row[j], min(row[j] + 1, row[j - 1] + 1, last + (x != y))
    return row[-1]


@pytest.fixture(scope="module")
def base(spark):
    rng = random.Random(3)
    words = {"".join(rng.choice("abé𝄞") for _ in range(rng.randint(0, 14))) for _ in range(150)}
    words |= {"zz" + "".join(rng.choice("abcdef") for _ in range(6)) for _ in range(60)}  # one segment in all
    rows = [(i, s, len(s)) for i, s in enumerate(sorted(words), 1)]
    return spark.createDataFrame(rows, "sid long, s string, n int")


@pytest.mark.parametrize("k,q", [(0, 3), (1, 3), (2, None), (2, 3), (2, 2), (4, None), (4, 3)])
def test_all_pairs(base, k, q):
    rows = [(r["n"], r["sid"], r["s"]) for r in base.collect()]
    want = {(r[1], s[1], distance(r[2], s[2])) for r in rows for s in rows if s[:2] < r[:2] and r[0] - s[0] <= k}
    want = {x for x in want if x[2] <= k}
    got = [tuple(x) for x in det_join(base, k, q).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    assert {x[:2] for x in want} <= {tuple(x) for x in det_candidates(base, k, q).select("rid", "sid").collect()}


def test_pairs_are_compared_before_they_move(base):
    plan = det_join(base, 2, None)._jdf.queryExecution().optimizedPlan().toString()
    assert 0 <= plan.find("Aggregate") < plan.find("levenshtein")  # below the aggregation by pair; before, above it
