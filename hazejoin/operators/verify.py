"""Exact verification of pairs: over all worlds, over tries complete or grown on demand, and over merged states."""

from __future__ import annotations

from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import ustring as us

VERIFIERS = ("naive", "trie_full", "trie_lazy", "merged")


def verify_naive(pairs: DataFrame, k: int, *carried: str) -> DataFrame:
    """(rid, sid, carried, prob): the instances of both strings against each other, by the built-in bounded edit distance."""
    left = pairs.select("rid", "sid", *carried, "s_pos", F.explode(us.worlds(F.col("r_pos"))).alias("r"))
    both = left.select("rid", "sid", *carried, "r", F.explode(us.worlds(F.col("s_pos"))).alias("s"))
    near = F.levenshtein(F.col("r.s"), F.col("s.s"), k) >= 0
    return both.groupBy("rid", "sid", *carried).agg(F.sum(F.when(near, F.col("r.p") * F.col("s.p")).otherwise(F.lit(0.0))).alias("prob"))


class Trie:
    """The complete trie of a string's worlds, level by level: for each node its parent, letter and, at the last level, probability."""

    def __init__(self, pos: list):
        self.parents, self.letters, self.depths = [-1], [""], [0]
        level, mass = [0], [1.0]
        self.children: list[list[int]] = [[]]
        for depth, alts in enumerate(pos, 1):
            next_level, next_mass = [], []
            for node, p in zip(level, mass, strict=True):
                for a in alts:
                    new = len(self.parents)
                    self.parents.append(node)
                    self.letters.append(a["c"])
                    self.depths.append(depth)
                    self.children.append([])
                    self.children[node].append(new)
                    next_level.append(new)
                    next_mass.append(p * a["p"])
            level, mass = next_level, next_mass
        self.leaves = dict(zip(level, mass, strict=True))

    def near_root(self, k: int) -> dict[int, int]:
        """Nodes within k of the empty string: those of depth up to k. Ids grow with depth."""
        return {v: d for v, d in enumerate(self.depths) if d <= k}

    def step(self, near: dict[int, int], c: str, k: int) -> dict[int, int]:
        """Nodes within k of a prefix one letter longer, from those of the prefix: the letter left out, put in, or set against a node's own."""
        out: dict[int, int] = {}
        for v, d in near.items():
            if d < k and d + 1 < out.get(v, k + 1):
                out[v] = d + 1
            for child in self.children[v]:
                own = d + (self.letters[child] != c)
                if own <= k and own < out.get(child, k + 1):
                    out[child] = own
        queue = sorted(out)  # parents come before children
        at = 0
        while at < len(queue):
            v = queue[at]
            at += 1
            if out[v] < k:
                for child in self.children[v]:
                    if out[v] + 1 < out.get(child, k + 1):
                        if child not in out:
                            queue.append(child)
                        out[child] = out[v] + 1
        return out

    def leaf_mass(self, near: dict[int, int]) -> float:
        return sum(self.leaves[v] for v in near if v in self.leaves)


def by_trie(trie: Trie, s: list, k: int, lazy: bool = True, tau: float | None = None) -> tuple[float, int]:
    """(probability, nodes of S made). Depth first; ``lazy`` makes a node's children only where some node of R is near.

    With ``tau`` it stops as soon as the answer is known; the probability is then a part of the whole.
    """
    total, nodes, left = 0.0, 1, 1.0
    stack = [(0, 1.0, trie.near_root(k))]
    n = len(s)
    while stack:
        depth, mass, near = stack.pop()
        if depth == n:
            total += mass * trie.leaf_mass(near)
            left -= mass
        elif near or not lazy:
            for a in s[depth]:
                nodes += 1
                stack.append((depth + 1, mass * a["p"], trie.step(near, a["c"], k)))
        else:
            left -= mass
        if tau is not None and (total > tau + 1e-9 or total + left <= tau - 1e-9):
            break
    return total, nodes


def by_merging(trie: Trie, s: list, k: int) -> tuple[float, int]:
    """As by_trie, but nodes of S at one depth with the same near nodes are one state, as all that follows is the same."""
    states: dict[tuple, float] = {tuple(sorted(trie.near_root(k).items())): 1.0}
    made = 1
    for alts in s:
        new: dict[tuple, float] = {}
        for key, mass in states.items():
            near = dict(key)
            for a in alts:
                got = tuple(sorted(trie.step(near, a["c"], k).items()))
                if got:
                    new[got] = new.get(got, 0.0) + mass * a["p"]
        states = new
        made += len(new)
    return sum(mass * trie.leaf_mass(dict(key)) for key, mass in states.items()), made


def _by_rows(r: list, s: list, k: int, max_states: int = 5_000_000) -> tuple[float, int]:
    """For strings with too many worlds for a trie: certain letters of R by themselves make one row, so both sides merge.

    A state is the band of distances between the prefixes under one choice of R's letters near the diagonal; it is
    kept per choice of the last 2k + 1 letters of each side, which is all that later cells depend on.
    """
    n, m = len(r), len(s)
    if abs(n - m) > k:
        return 0.0, 0
    far = k + 1
    # state: (letters of S still in reach, distances of R prefix x to S prefixes in the band) -> mass
    states: dict[tuple, float] = {("", tuple(min(y, far) for y in range(-k, k + 1) if y >= 0)): 1.0}
    made = 1

    def extend(states: dict, y: int) -> dict:
        if y > m:
            return states
        new: dict = {}
        for (seen, row), mass in states.items():
            for a in s[y - 1]:
                key = (seen + a["c"], row)
                new[key] = new.get(key, 0.0) + mass * a["p"]
        return new

    for y in range(1, min(k, m) + 1):
        states = extend(states, y)
    low = 0  # row holds the distances for y = low .. high
    for x in range(1, n + 1):
        states = extend(states, x + k)
        new_low, new_high = max(0, x - k), min(m, x + k)
        new: dict = {}
        for (seen, row), mass in states.items():
            offset = min(m, x + k) - len(seen)  # seen holds the letters offset+1 .. min(m, x+k)
            for a in r[x - 1]:
                out: list[int] = []
                for y in range(new_low, new_high + 1):
                    up = row[y - low] if 0 <= y - low < len(row) else far
                    diag = row[y - 1 - low] if 0 <= y - 1 - low < len(row) else far
                    best = min(up + 1, out[-1] + 1 if out else far)
                    if y > 0:
                        best = min(best, diag + (seen[y - 1 - offset] != a["c"]))
                    else:
                        best = min(x, far)
                    out.append(min(best, far))
                if min(out) <= k:
                    keep_from = max(0, x + 1 - k - 1)  # the next row uses letters from y = x + 1 - k on
                    key = (seen[max(0, keep_from - offset) :], tuple(out))
                    new[key] = new.get(key, 0.0) + mass * a["p"]
        states, low = new, new_low
        made += len(new)
        if len(new) > max_states:
            raise ValueError(f"a pair needs more than {max_states} states at a time to be verified")
    return sum(mass for (_, row), mass in states.items() if row[m - low] <= k), made


def verify_pairs(pairs: DataFrame, k: int, verifier: str = "trie_lazy", tau: float | None = None, max_worlds: float = 20000.0, skip: str | None = None, max_states: int = 5_000_000) -> DataFrame:
    """(rid, sid, prob, nodes) of pairs (rid, sid, r_pos, s_pos); a column ``decision`` comes along.

    Pairs are dealt by rid with a salt and sorted, so a task builds a string's trie once for the candidates it has.
    Strings with more than ``max_worlds`` worlds take no trie: their pairs merge states on both sides, and a pair whose
    states pass ``max_states`` ends the job. Pairs decided as ``skip`` pass through without a probability, in the same
    pass, and their strings are not moved.
    """
    if verifier not in VERIFIERS:
        raise ValueError(f"verifier must be one of {VERIFIERS}")
    carried = ["decision"] if "decision" in pairs.columns else []
    if skip is not None and not carried:
        raise ValueError("skip needs a column decision")
    if verifier == "naive":
        if skip is None:
            return verify_naive(pairs, k, *carried).withColumn("nodes", F.lit(0).cast("long"))
        # a skipped pair has one empty world a side
        blank = F.array().cast(us.POS)
        left_out = F.col("decision") == skip
        kept = pairs.withColumns({c: F.when(left_out, blank).otherwise(F.col(c)) for c in ("r_pos", "s_pos")})
        got = verify_naive(kept, k, *carried)
        return got.withColumns({"prob": F.when(left_out, F.lit(None).cast("double")).otherwise(F.col("prob")), "nodes": F.lit(0).cast("long")})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        owner, trie = None, None
        for batch in batches:
            rids, sids = batch.column(0), batch.column(1)
            probs, counts = [], []
            r_col, s_col = batch.column(2), batch.column(3)
            for i, rid in enumerate(rids.to_pylist()):
                s = s_col[i].as_py()
                if s is None:
                    probs.append(None)
                    counts.append(0)
                    continue
                if rid != owner:
                    owner, r = rid, r_col[i].as_py()
                    worlds = 1.0
                    for alts in r:
                        worlds *= len(alts)
                    trie = Trie(r) if worlds <= max_worlds else None
                if trie is None:
                    got = _by_rows(r, s, k, max_states)
                elif verifier == "merged":
                    got = by_merging(trie, s, k)
                else:
                    got = by_trie(trie, s, k, verifier == "trie_lazy", tau)
                probs.append(got[0])
                counts.append(got[1])
            yield pa.RecordBatch.from_arrays([rids, sids, pa.array(probs, pa.float64()), pa.array(counts, pa.int64()), *batch.columns[4:]], names=["rid", "sid", "prob", "nodes", *carried])

    both = [F.col(c) if skip is None else F.when(F.col("decision") != skip, F.col(c)).alias(c) for c in ("r_pos", "s_pos")]
    dealt = pairs.select("rid", "sid", *both, *carried).repartition("rid", F.pmod(F.xxhash64("sid"), F.lit(8))).sortWithinPartitions("rid")
    return dealt.mapInArrow(run, "rid long, sid long, prob double, nodes long" + "".join(f", {c} string" for c in carried))
