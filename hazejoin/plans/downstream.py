"""What follows a join: clusters, best partners, cleaning, and the inner products of SQL registration."""

from __future__ import annotations

import re

import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions import ustring as us
from ..operators.cdf import brackets, dense
from ..operators.tables import materialize
from ..operators.verify import Trie, by_merging


def similarity_clusters(nodes: DataFrame, pairs: DataFrame, rounds: int = 50) -> DataFrame:
    """(sid, root): connected components of the join's result; the root is the least id. Labels are halved along their own roots each round and written to the shared folder."""
    both = materialize(pairs.select("rid", "sid").union(pairs.select(F.col("sid"), F.col("rid"))).distinct())
    labels = materialize(nodes.select("sid", F.col("sid").alias("root")))
    for _ in range(rounds):
        offered = both.join(labels.select(F.col("sid").alias("other"), "root"), both["sid"] == F.col("other")).groupBy("rid").agg(F.min("root").alias("offer"))
        lower = labels.join(offered, labels["sid"] == offered["rid"], "left").select("sid", "root", F.least("root", "offer").alias("low"))
        onward = lower.join(labels.select(F.col("sid").alias("at"), F.col("root").alias("jump")), F.col("low") == F.col("at"), "left")
        new = materialize(onward.select("sid", F.least("low", "jump").alias("root"), (F.least("low", "jump") < F.col("root")).alias("moved")))
        labels = new.select("sid", "root")
        if new.where("moved").isEmpty():
            return labels
    raise RuntimeError(f"clusters did not settle in {rounds} rounds")


def top_partners(result: DataFrame, n: int) -> DataFrame:
    """(node, partner, prob, rank): each string's ``n`` most probable partners, ties to the smaller id."""
    both = result.select(F.col("rid").alias("node"), F.col("sid").alias("partner"), "prob").union(result.select(F.col("sid"), F.col("rid"), "prob"))
    rank = F.row_number().over(Window.partitionBy("node").orderBy(F.desc("prob"), "partner"))
    return both.withColumn("rank", rank).where(F.col("rank") <= n)


def clean(strings: DataFrame, result: DataFrame) -> DataFrame:
    """(sid, s, replacement): each string's likeliest reading, and the one of its cluster's least member."""
    roots = similarity_clusters(strings, result)
    text = strings.select("sid", us.most_likely_string(F.col("pos")).alias("s"))
    return roots.join(text, "sid").join(text.select(F.col("sid").alias("root"), F.col("s").alias("replacement")), "root").select("sid", "s", "replacement")


def register_sql(spark: SparkSession) -> None:
    """SQL functions us_parse, us_match_prob, us_cdf_bounds, us_similar_prob, us_at_least (an aggregate) and the table function us_worlds."""
    @F.arrow_udf(us.POS)
    def us_parse(text: pa.Array) -> pa.Array:
        out = []
        for t in text.to_pylist():
            parts = re.findall(r"\{[^}]*\}|[^{}]", t) if t is not None else None
            out.append(None if parts is None else [sorted(({"c": c, "p": float(p)} for c, p in re.findall(r"\(\s*(.)\s*,\s*([0-9.eE+-]+)\s*\)", x)), key=lambda a: a["c"]) if len(x) > 1 else [{"c": x, "p": 1.0}] for x in parts])
        return pa.array(out, pa.list_(pa.list_(pa.struct([("c", pa.string()), ("p", pa.float64())]))))

    @F.arrow_udf("double")
    def us_match_prob(w: pa.Array, pos: pa.Array, start: pa.Array) -> pa.Array:
        out = []
        for a, x, i in zip(w.to_pylist(), pos.to_pylist(), start.to_pylist(), strict=True):
            p = 1.0 if i >= 1 and i - 1 + len(a) <= len(x) else 0.0
            for c, alts in zip(a, x[i - 1 :], strict=False):
                p *= sum(o["p"] for o in alts if o["c"] == c)
            out.append(p)
        return pa.array(out, pa.float64())

    @F.pandas_udf("double")
    def us_at_least(alpha: pd.Series, need: pd.Series) -> float:
        n = int(need.iloc[0]) if len(need) else 0
        below = [1.0] + [0.0] * (n - 1) if n > 0 else []  # P(so many events), for numbers below need only
        for a in alpha:
            below = [v * (1 - a) + (below[j - 1] * a if j else 0.0) for j, v in enumerate(below)]
        return float(max(0.0, 1 - sum(below)))

    @F.udtf(returnType="s string, p double")
    class us_worlds:  # noqa: N801
        def eval(self, pos):
            def grow(i: int, s: str, p: float):
                if i == len(pos):
                    yield s, p
                else:
                    for a in pos[i]:
                        yield from grow(i + 1, s + a["c"], p * a["p"])

            yield from grow(0, "", 1.0)

    @F.arrow_udf("double")
    def us_similar_prob(r: pa.Array, s: pa.Array, k: pa.Array) -> pa.Array:
        out = []
        for x, y, d in zip(r.to_pylist(), s.to_pylist(), k.to_pylist(), strict=True):
            out.append(None if x is None or y is None else by_merging(Trie(x), y, d)[0])
        return pa.array(out, pa.float64())

    @F.arrow_udf("lo double, hi double")
    def us_cdf_bounds(r: pa.Array, s: pa.Array, k: pa.Array) -> pa.Array:
        lo, hi = [], []
        for x, y, d in zip(r.to_pylist(), s.to_pylist(), k.to_pylist(), strict=True):
            if not x or not y:
                a = c = float(max(len(x or []), len(y or [])) <= d)
            else:
                letters = {alt["c"]: i for i, alt in enumerate({a["c"]: a for pos in (x, y) for alts in pos for a in alts}.values())}
                a, c = (float(v[0]) for v in brackets(dense([x], letters), dense([y], letters), d))
            lo.append(a)
            hi.append(c)
        return pa.StructArray.from_arrays([pa.array(lo, pa.float64()), pa.array(hi, pa.float64())], names=["lo", "hi"])

    spark.udf.register("us_similar_prob", us_similar_prob)
    spark.udf.register("us_cdf_bounds", us_cdf_bounds)
    spark.udf.register("us_parse", us_parse)
    spark.udf.register("us_match_prob", us_match_prob)
    spark.udf.register("us_at_least", us_at_least)
    spark.udtf.register("us_worlds", us_worlds)


def worlds_by_sql(spark: SparkSession, strings: DataFrame) -> DataFrame:
    """(sid, s, p) by the table function and a lateral join."""
    register_sql(spark)
    return spark.sql("SELECT u.sid, w.s, w.p FROM {strings} u, LATERAL us_worlds(u.pos) w", strings=strings)
