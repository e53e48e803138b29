"""Lower and upper bounds on the distribution of the edit distance of two uncertain strings, by one banded table."""

from __future__ import annotations

from collections import defaultdict
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def dense(strings: list, letters: dict[str, int]) -> np.ndarray:
    """Equally long uncertain strings as (string, place, letter) probabilities."""
    out = np.zeros((len(strings), len(strings[0]), len(letters)))
    for i, pos in enumerate(strings):
        for j, alts in enumerate(pos):
            for a in alts:
                out[i, j, letters[a["c"]]] += a["p"]
    return out


def brackets(r: np.ndarray, s: np.ndarray, k: int, tight: bool = True, banded: bool = True) -> tuple[np.ndarray, np.ndarray]:
    """For pairs of equal shapes, bounds (lo, hi) on P(distance <= k).

    A cell holds bounds on P(distance of the two prefixes <= j) for j = 0 .. k. Where the last letters agree, with
    probability p, the distance is that of the diagonal cell; else it's one more than the least of three. The lower
    bound follows one neighbour: the diagonal one or, whichever is better, the one with the largest vector (printed
    rule) or any (tight rule). The upper bound adds the neighbours up. Cells off the band |x - y| <= k are 0.
    """
    pairs, n, m = len(r), r.shape[1], s.shape[1]
    if abs(n - m) > k:
        return np.zeros(pairs), np.zeros(pairs)
    agree = np.einsum("pxc,pyc->pxy", r, s)
    steps = np.arange(k + 1)
    edge = lambda d: np.broadcast_to((steps >= d).astype(float), (pairs, k + 1))
    zero = np.zeros((pairs, k + 1))
    down = lambda v: np.concatenate([np.zeros((pairs, 1)), v[:, :-1]], axis=1)  # noqa: E731  the same for j - 1
    row: dict[int, tuple[np.ndarray, np.ndarray]] = {y: (edge(y), edge(y)) for y in range(m + 1) if not banded or y <= k}
    for x in range(1, n + 1):
        new: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        if not banded or x <= k:
            new[0] = (edge(x), edge(x))
        for y in range(max(1, x - k) if banded else 1, (min(m, x + k) if banded else m) + 1):
            p = agree[:, x - 1, y - 1][:, None]
            l1, u1 = row.get(y - 1, (zero, zero))
            l2, u2 = row.get(y, (zero, zero))
            l3, u3 = new.get(y - 1, (zero, zero))
            if tight:
                lo = np.maximum(p * l1 + (1 - p) * down(l1), np.maximum(down(l2), down(l3)))
            else:
                best = l1
                for other in (l2, l3):
                    differ = best != other
                    first = differ.argmax(axis=1)
                    larger = (other[np.arange(pairs), first] > best[np.arange(pairs), first]) & differ.any(axis=1)
                    best = np.where(larger[:, None], other, best)
                lo = np.maximum(p * l1, (1 - p) * down(best))
            hi = np.minimum(1.0, p * u1 + (1 - p) * down(u1) + down(u2) + down(u3))
            new[y] = (lo, hi)
        row = new
    lo, hi = row[m]
    return lo[:, k], hi[:, k]


def cdf_udf(k: int, cdf_lower: str = "tight", banded: bool = True):
    """Arrow function (pos of R, pos of S) -> struct(lo, hi). A batch's pairs of equal lengths go through the table at once."""
    if cdf_lower not in ("tight", "printed"):
        raise ValueError("cdf_lower must be tight or printed")

    @F.arrow_udf("lo double, hi double")
    def run(parts: Iterator[tuple[pa.Array, pa.Array]]) -> Iterator[pa.Array]:
        for left, right in parts:
            lo, hi = np.zeros(len(left)), np.zeros(len(left))
            shapes: dict[tuple[int, int], list[int]] = defaultdict(list)
            letters: dict[str, int] = {}
            rs, ss = left.to_pylist(), right.to_pylist()
            for i, (a, c) in enumerate(zip(rs, ss, strict=True)):
                shapes[len(a), len(c)].append(i)
                for pos in (a, c):
                    for alts in pos:
                        for alt in alts:
                            letters.setdefault(alt["c"], len(letters))
            for (n, m), at in shapes.items():
                if not n or not m:
                    lo[at] = hi[at] = float(max(n, m) <= k)
                    continue
                for cut in range(0, len(at), 2048):
                    own = at[cut : cut + 2048]
                    lo[own], hi[own] = brackets(dense([rs[i] for i in own], letters), dense([ss[i] for i in own], letters), k, cdf_lower == "tight", banded)
            yield pa.StructArray.from_arrays([pa.array(lo), pa.array(hi)], names=["lo", "hi"])

    return run


def cdf_bounds(pairs: DataFrame, k: int, cdf_lower: str = "tight", banded: bool = True) -> DataFrame:
    """``pairs`` (with r_pos, s_pos) with lo and hi."""
    out = pairs.withColumn("_b", cdf_udf(k, cdf_lower, banded)("r_pos", "s_pos"))
    return out.withColumns({"lo": F.col("_b.lo"), "hi": F.col("_b.hi")}).drop("_b")


def cdf_decision(tau: float, use: str = "both", eps: float = 1e-9) -> Column:
    """accept, reject or verify, from lo and hi; ``use`` may leave one side out."""
    if use not in ("both", "lower", "upper"):
        raise ValueError("use must be both, lower or upper")
    lower = F.col("lo") > tau + eps if use != "upper" else F.lit(False)
    upper = F.col("hi") <= tau - eps if use != "lower" else F.lit(False)
    return F.when(lower, "accept").when(upper, "reject").otherwise("verify")
