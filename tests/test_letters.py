"""Letters go before the aggregation by pair and lose nothing; certain strings' probes; lists that are asked for only."""

import random

from hazejoin.operators import qgram
from hazejoin.plans.baselines import brute_force
from hazejoin.plans.config import JoinConfig
from hazejoin.plans.join import segment_pairs, similarity_search

from test_bounds import collection, ustring


def test_letters_lose_no_similar_pair(spark):
    rng = random.Random(5)
    u = collection(spark, [ustring(rng, rng.choice([3, 5, 6, 7]), "ABCDEFGH") for _ in range(40)])
    cfg = JoinConfig(k=2, tau=0.0, q=2)
    ids = lambda df: {(r["rid"], r["sid"]) for r in df.select("rid", "sid").collect()}
    every, few = ids(segment_pairs(u, u, cfg, True)), ids(segment_pairs(u, u, cfg, True, letters=True))
    assert ids(brute_force(u, u, 2, 0.0, True)) & every <= few < every
    s = u.where("sid % 3 = 0")
    assert ids(similarity_search(u, s, cfg, same=False)) == ids(brute_force(u, s, 2, 0.0, False))
    rows = lambda df: {(r["rid"], r["l"], r["x"], r["w"]): r["pr"] for r in df.collect()}
    index = qgram.build_index(s, 2, 2)
    held = {(r["len"], r["x"], r["w"]) for r in index.collect()}
    whole, asked = rows(qgram.probe_set(u, 2, 2, longer=True)), rows(qgram.probe_set(u, 2, 2, longer=True, lists=index))
    assert asked == {key: p for key, p in whole.items() if key[1:] in held}
