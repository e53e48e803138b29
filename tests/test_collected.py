"""No side that grows with the strings is collected, however small the file that it is listed from."""

import pytest
from pyspark.sql import functions as F

from hazejoin.operators.tables import materialize
from hazejoin.plans.config import JoinConfig
from hazejoin.plans.deterministic import det_join
from hazejoin.plans.join import similarity_self_join
from hazejoin.plans.workloads import size_sweep
from hazejoin.sources.datagen import base_of, uncertainize


@pytest.fixture(scope="module")
def base(spark):
    texts = [a + b for a in ("the house of", "a horse for", "those hours") for b in (" mary", " marie", " harry")]
    return materialize(base_of(spark.createDataFrame([(t,) for t in texts], "s string"), "s"))


def plan(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_within_edits(base):
    assert "Broadcast" not in plan(det_join(base, 4, None))
    assert "Broadcast" not in plan(uncertainize(base, 0.2, 5, 8))


def test_uncertain_self_join(base):
    u = materialize(uncertainize(base, 0.2, 5, 8))
    assert "Broadcast" not in plan(similarity_self_join(u, JoinConfig(k=2, tau=0.1)))


def test_sequences(spark, base):
    long = materialize(base.select("sid", F.repeat("s", 2).alias("s"), (2 * F.col("n")).alias("n")))
    u = materialize(uncertainize(long, 0.1, 5, 8))
    assert "Broadcast" not in plan(similarity_self_join(u, JoinConfig(k=4, tau=0.01)))


def test_sizes_run_one_at_a_time(base):
    u, cfg = materialize(uncertainize(base, 0.2, 5, 8)), JoinConfig(k=2, tau=0.1, emit_prob=False)
    sizes = size_sweep(u, cfg, [5, 9])
    assert "Join" not in plan(sizes)
    assert {r["n"]: r["pairs"] for r in sizes.collect()} == {n: similarity_self_join(u.where(f"sid <= {n}"), cfg).count() for n in (5, 9)}
