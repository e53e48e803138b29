"""All configurations return what brute force returns; edges of the thresholds."""

import random

import pytest

from hazejoin.plans.baselines import brute_force
from hazejoin.plans.config import CONFIGURATIONS, JoinConfig
from hazejoin.plans.join import cascade, similarity_join, similarity_self_join

from test_bounds import collection, ustring


def pairs(df):
    return {(r["rid"], r["sid"]): r["prob"] for r in df.collect()}


@pytest.fixture(scope="module")
def u(spark):
    rng = random.Random(1)
    return collection(spark, [ustring(rng, rng.choice([0, 1, 2, 4, 5, 6, 7]), "ABC") for _ in range(30)])


@pytest.mark.parametrize("name", list(CONFIGURATIONS))
def test_configurations(u, name):
    cfg = JoinConfig(k=1, tau=0.2, q=2).but(**CONFIGURATIONS[name])
    assert pairs(similarity_self_join(u, cfg)) == pairs(brute_force(u, u, 1, 0.2, True))


@pytest.mark.parametrize("k,tau", [(0, 0.0), (2, 0.0), (2, 1.0), (3, 0.05)])
def test_edges(u, k, tau):
    assert pairs(similarity_self_join(u, JoinConfig(k=k, tau=tau, q=2))) == pairs(brute_force(u, u, k, tau, True))


def test_two_collections_and_caps(u):
    s = u.where("sid % 2 = 0")
    want = pairs(brute_force(u, s, 2, 0.1, False))
    assert pairs(similarity_join(u, s, JoinConfig(k=2, tau=0.1, q=2))) == want
    assert pairs(similarity_join(u, s, JoinConfig(k=2, tau=0.1, q=2, max_instances=2.0, max_worlds=1.0))) == want
    assert pairs(similarity_self_join(u, JoinConfig(k=1, tau=0.2, q=2, generation="rarest"))) == pairs(brute_force(u, u, 1, 0.2, True))


def test_budget_guards_the_quadratic_plan(u):
    with pytest.raises(ValueError):
        similarity_self_join(u, JoinConfig(k=1, tau=0.2, use_qgram=False, pair_budget=3))


def test_no_cross_product(u):
    plan = cascade(u, u, JoinConfig(k=1, tau=0.2, q=2), True).candidates._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "BroadcastNestedLoopJoin" not in plan
