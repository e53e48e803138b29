"""SQL twins of the paper-side queries, as text that DuckDB runs on the same tables.

They share nothing with the Spark plans: worlds are listed by recursion, and every probability is a sum over worlds.
"""

from __future__ import annotations

PARTS = "SELECT DISTINCT p_name AS s FROM part WHERE p_name IS NOT NULL"
WORDS = "SELECT DISTINCT w AS s FROM (SELECT unnest(regexp_extract_all(lower(text), '[a-z]+')) AS w FROM documents WHERE lang = 'en') WHERE length(w) BETWEEN 8 AND 12"
TOKENS = WORDS + " ORDER BY s LIMIT 300"
CUSTOMERS = "SELECT DISTINCT c_name AS s FROM customer WHERE c_custkey < 60"
SHORT = """SELECT DISTINCT unnest([v, substr(v, 1, 1), substr(v, 1, 2), substr(v, 1, 3), '']) AS s FROM (SELECT r_name AS v FROM region
 UNION SELECT n_name FROM nation UNION SELECT p_type FROM part UNION SELECT c_mktsegment FROM customer) WHERE v IS NOT NULL"""


def uncertain(base: str, theta: float, gamma: int, max_unc: int = 99, at: str = "") -> str:
    """CTEs base, u (sid, i, c, p) and world (sid, n, s, p); names end in ``at``."""
    return f"""base{at} AS (SELECT row_number() OVER (ORDER BY s) AS sid, s, length(s) AS n FROM ({base})),
near{at} AS (SELECT a.sid, a.n, b.s AS t FROM base{at} a JOIN base{at} b ON levenshtein(a.s, b.s) <= 4),
cnt{at} AS (SELECT sid, i, substr(t, i, 1) AS c, count(*) AS cnt FROM (SELECT sid, t, unnest(range(1, least(length(t), n) + 1)) AS i FROM near{at}) GROUP BY ALL),
rk{at} AS (SELECT c.*, b.n, row_number() OVER (PARTITION BY c.sid, i ORDER BY (c.c = substr(b.s, i, 1)) DESC, cnt DESC, c.c) AS rn, count(*) OVER (PARTITION BY c.sid, i) AS letters FROM cnt{at} c JOIN base{at} b ON b.sid = c.sid),
kept{at} AS (SELECT * FROM rk{at} WHERE rn <= {gamma}),
cand{at} AS (SELECT sid, i, n, max(letters) AS letters FROM kept{at} GROUP BY sid, i, n HAVING count(*) >= 2),
chosen{at} AS (SELECT sid, i FROM (SELECT *, row_number() OVER (PARTITION BY sid ORDER BY letters DESC, i) AS place FROM cand{at}) WHERE place <= least(ceil(CAST({theta} AS DOUBLE) * n), {max_unc})),
u{at} AS (SELECT k.sid, k.i, k.c, k.cnt / sum(k.cnt) OVER (PARTITION BY k.sid, k.i) AS p FROM kept{at} k JOIN chosen{at} USING (sid, i)
 UNION ALL SELECT b.sid, b.i, substr(b.s, b.i, 1), CAST(1 AS DOUBLE) FROM (SELECT sid, s, unnest(range(1, n + 1)) AS i FROM base{at}) b WHERE NOT EXISTS (SELECT 1 FROM chosen{at} h WHERE h.sid = b.sid AND h.i = b.i)),
w{at} AS (SELECT sid, n, CAST(0 AS BIGINT) AS i, '' AS s, CAST(1 AS DOUBLE) AS p FROM base{at}
 UNION ALL SELECT w.sid, w.n, w.i + 1, w.s || u.c, w.p * u.p FROM w{at} w JOIN u{at} u ON u.sid = w.sid AND u.i = w.i + 1),
world{at} AS (SELECT sid, n, s, p FROM w{at} WHERE i = n)"""


F1 = uncertain(PARTS, 0.2, 5)
F2 = uncertain(TOKENS, 0.2, 3, at="2")
RECURSIVE = "WITH RECURSIVE "


def pairs(k: int, at: str = "") -> str:
    """CTE prob (rid, sid, prob) over all pairs of a self join with some similar world."""
    return f"""prob AS (SELECT r.sid AS rid, s.sid AS sid, sum(r.p * s.p) AS prob FROM world{at} r JOIN world{at} s
 ON (s.n < r.n OR (s.n = r.n AND s.sid < r.sid)) AND r.n - s.n <= {k} WHERE levenshtein(r.s, s.s) <= {k} GROUP BY ALL)"""


def self_join(cte: str, k: int, tau: float, at: str = "") -> str:
    return f"{RECURSIVE}{cte}, {pairs(k, at)} SELECT rid, sid, round(prob, 9) AS prob FROM prob WHERE round(prob, 9) > {tau}"


def layout(k: int, q: int, source: str = "base") -> str:
    """CTE seg (sid, n, m, x, start, size)."""
    return f"""parts_ AS (SELECT sid, n, greatest({k} + 1, n // {q}) AS m FROM {source} WHERE n >= greatest({k} + 1, n // {q})),
seg AS (SELECT sid, n, m, x, (x - 1) * (n // m) + greatest(x - 1 - (m - n % m), 0) + 1 AS start, n // m + CAST(x > m - n % m AS BIGINT) AS size
 FROM (SELECT *, unnest(range(1, m + 1)) AS x FROM parts_))"""


def segment_instances(k: int, q: int) -> str:
    """CTE inst (sid, len, x, w, p)."""
    return f"{layout(k, q)}, inst AS (SELECT sid, seg.n AS len, x, substr(s, start, size) AS w, sum(p) AS p FROM world JOIN seg USING (sid) GROUP BY ALL)"


def spots(k: int, q: int, window: str, longer: bool = False) -> str:
    """CTE spot (rid, l, x, size, start): where string rid looks for segment x of a string of length l."""
    low, high = {"position_aware": (f"start - CAST(floor(({k} - (rn - l)) / 2.0) AS BIGINT)", f"start + CAST(floor(({k} + (rn - l)) / 2.0) AS BIGINT)"), "shift_k": (f"start - {k}", f"start + {k}"), "all": ("1", "rn")}[window]
    return f"""reach AS (SELECT sid AS rid, n AS rn, unnest(range(greatest(n - {k}, {k + 1}), n + 1 + {k if longer else 0})) AS l FROM base),
lens AS (SELECT DISTINCT l AS n, l AS sid FROM reach), {layout(k, q, "lens").replace("parts_", "lparts").replace("seg AS", "lseg AS")},
spot AS (SELECT rid, l, x, size, unnest(range(greatest({low}, 1), least({high}, rn - size + 1) + 1)) AS start FROM reach JOIN lseg ON lseg.n = l)"""


def probes(how: str = "exact") -> str:
    """CTE probe (rid, l, x, w, pr): from the worlds of rid, each counted once ('exact') or once per start ('naive_sum')."""
    distinct = "DISTINCT" if how == "exact" else ""
    start = "" if how == "exact" else ", start"
    return f"""hit AS (SELECT {distinct} rid, l, x, world.s AS whole, p{start}, substr(world.s, start, size) AS w FROM spot JOIN world ON world.sid = rid),
probe AS (SELECT rid, l, x, w, sum(p) AS pr FROM hit GROUP BY rid, l, x, w)"""


ALPHA = """alpha AS (SELECT rid, inst.sid AS sid, probe.x AS x, least(sum(pr * p), 1) AS alpha FROM probe JOIN inst ON inst.len = probe.l AND inst.x = probe.x AND inst.w = probe.w
 JOIN base r ON r.sid = rid WHERE inst.len < r.n OR (inst.len = r.n AND inst.sid < rid) GROUP BY ALL)"""
#: Matched segments per pair with the count needed.
PACKED = """packed AS (SELECT rid, a.sid AS sid, any_value(m) AS m, list(alpha ORDER BY alpha) AS al FROM alpha a JOIN parts_ ON parts_.sid = a.sid GROUP BY rid, a.sid)"""


def filtered(k: int, q: int, window: str = "position_aware", how: str = "exact") -> str:
    """All CTEs of the segment filter up to ``packed``, on F1."""
    return f"{RECURSIVE}{F1}, {segment_instances(k, q)}, {spots(k, q, window)}, {probes(how)}, {ALPHA}, {PACKED}"


def independent(k: int) -> str:
    """SQL expression over ``packed``: P(at least m - k events) by listing subsets."""
    return f"""(CASE WHEN m - {k} <= 0 THEN 1 ELSE coalesce(list_sum(list_transform(range(0, CAST(pow(2, len(al)) AS BIGINT)), lambda mask: CASE WHEN bit_count(mask) >= m - {k}
 THEN list_product(list_transform(range(0, len(al)), lambda j: CASE WHEN (mask >> j) & 1 = 1 THEN al[j + 1] ELSE 1 - al[j + 1] END)) ELSE 0 END)), 0) END)"""


def safe(k: int) -> str:
    return f"(CASE WHEN m - {k} <= 0 THEN 1 ELSE least(1, list_min(list_transform(range(0, m - {k}), lambda j: coalesce(list_sum(al[1:greatest(len(al) - j, 0)]), 0) / (m - {k} - j)))) END)"


LETTERS = "letters AS (SELECT DISTINCT sid, c FROM u)"
COUNTS = "counts AS (SELECT w.sid, l.c, length(w.s) - length(replace(w.s, l.c, '')) AS x, sum(w.p) AS p FROM world w JOIN (SELECT DISTINCT c FROM u) l ON true GROUP BY ALL)"
NEAR = """lp AS (SELECT r.sid AS rid, s.sid AS sid, r.n AS rn, s.n AS sn FROM base r JOIN base s ON (s.n < r.n OR (s.n = r.n AND s.sid < r.sid)) AND r.n - s.n <= {k})"""
GAPS = """gaps AS (SELECT rid, lp.sid AS sid, rn, sn, sum(a.p * b.p * greatest(b.x - a.x, 0)) AS nd FROM lp JOIN counts a ON a.sid = rid JOIN counts b ON b.sid = lp.sid AND b.c = a.c GROUP BY rid, lp.sid, rn, sn)"""


#: Least and expected frequency distances of length-compatible pairs, and the one-sided bound.
FREQ = f"""{COUNTS}, {GAPS}, ext AS (SELECT sid, c, min(x) AS lo, max(x) AS hi FROM counts GROUP BY ALL),
least_ AS (SELECT rid, lp.sid AS sid, greatest(sum(greatest(a.lo - b.hi, 0)), sum(greatest(b.lo - a.hi, 0))) AS fd FROM lp JOIN ext a ON a.sid = rid JOIN ext b ON b.sid = lp.sid AND b.c = a.c GROUP BY rid, lp.sid),
ab AS (SELECT rid, sid, rn, sn, nd, nd + rn - sn AS pd, (abs(rn - sn) + 2 * nd + rn - sn) / 2 AS a FROM gaps),
bb AS (SELECT *, greatest(0, (rn - sn) * (rn - sn) / 2 + abs(rn - sn) * (pd + nd) / 2 + least(rn * nd, sn * pd) - a * a) AS b2 FROM ab),
freq AS (SELECT rid, sid, fd, CASE WHEN a <= 2 + 1e-9 THEN 1 ELSE b2 / (b2 + (a - 2) * (a - 2)) END AS ub FROM bb JOIN least_ USING (rid, sid))"""


def brackets(name: str, banded: bool = True) -> str:
    """CTE ``name`` (rid, sid, tight, printed, hi): bounds on P(distance <= 2), cell by cell along the rows of each pair's table.

    A cell is a list of nine: the tight rule's, the printed rule's lower bounds, and the upper bounds for 0, 1, 2 edits.
    """
    edge = lambda d: "[" + ", ".join(f"CAST({j} >= {d} AS INT)::DOUBLE" for j in (0, 1, 2) * 3) + "]"
    tight = [f"greatest(p * a[{j + 1}] + (1 - p) * {f'a[{j}]' if j else 0}, {f'b[{j}]' if j else 0}, {f'c[{j}]' if j else 0})" for j in range(3)]
    printed = [f"greatest(p * a[{j + 4}], (1 - p) * {f'best[{j}]' if j else 0})" for j in range(3)]
    high = [f"least(1, p * a[{j + 7}] + (1 - p) * {f'a[{j + 6}]' if j else 0} + {f'b[{j + 6}]' if j else 0} + {f'c[{j + 6}]' if j else 0})" for j in range(3)]
    inside = "abs(x - (y + 1)) <= 2" if banded else "true"
    return f"""agree_{name} AS (SELECT rid, lp.sid AS sid, a.i AS x, b.i AS y, sum(a.p * b.p) AS p FROM lp JOIN u a ON a.sid = rid JOIN u b ON b.sid = lp.sid AND b.c = a.c GROUP BY ALL),
grid_{name} AS (SELECT rid, sid, rn, sn, CAST(0 AS BIGINT) AS x, sn AS y, CAST([] AS DOUBLE[][]) AS prev, list_transform(range(0, sn + 1), lambda d: {edge("d")}) AS cur FROM lp
 UNION ALL SELECT rid, sid, rn, sn, CASE WHEN y = sn THEN x + 1 ELSE x END, CASE WHEN y = sn THEN 0 ELSE y + 1 END, CASE WHEN y = sn THEN cur ELSE prev END,
  CASE WHEN y = sn THEN [{edge("(x + 1)")}] WHEN {inside} THEN list_append(cur, [{", ".join(tight + printed + high)}]) ELSE list_append(cur, [0::DOUBLE{", 0" * 8}]) END
 FROM (SELECT g.*, coalesce(q.p, 0) AS p, prev[g.y + 1] AS a, prev[g.y + 2] AS b, cur[g.y + 1] AS c, greatest(prev[g.y + 1][4:6], prev[g.y + 2][4:6], cur[g.y + 1][4:6]) AS best
  FROM grid_{name} g LEFT JOIN agree_{name} q ON q.rid = g.rid AND q.sid = g.sid AND q.x = g.x AND q.y = g.y + 1 WHERE NOT (g.x = rn AND g.y = sn))),
{name} AS (SELECT rid, sid, cur[sn + 1][3] AS tight, cur[sn + 1][6] AS printed, cur[sn + 1][9] AS hi FROM grid_{name} WHERE x = rn AND y = sn)"""


#: Pairs that share a list with their bound (for a certain R segments are independent), and all that stages are counted on.
STAGED = f"""{filtered(2, 3)}, {pairs(2)}, {NEAR.format(k=2)}, {FREQ}, {brackets("cdf")},
unsure AS (SELECT sid AS rid, count(DISTINCT CASE WHEN p < 1 THEN i END) AS n_unc FROM u GROUP BY sid),
scored AS (SELECT rid, sid, m, len(al) AS matched, CASE WHEN n_unc = 0 THEN {independent(2)} ELSE {safe(2)} END AS ub FROM packed JOIN unsure USING (rid))"""


def stages(tau: float) -> str:
    """(stage, pairs) of the whole cascade at ``tau``, over STAGED."""
    cand = f"SELECT rid, sid FROM scored WHERE matched >= m - 2 AND ub > {tau} - 1e-9"
    after = f"SELECT rid, sid FROM ({cand}) JOIN freq USING (rid, sid) WHERE fd <= 2 AND freq.ub > {tau} - 1e-9"
    decided = f"SELECT *, CASE WHEN tight > {tau} + 1e-9 THEN 'accept' WHEN hi <= {tau} - 1e-9 THEN 'reject' ELSE 'verify' END AS decision FROM ({after}) JOIN cdf USING (rid, sid)"
    rows = {
        "length": "lp", "evaluated": "scored", "rejected_by_count": "scored WHERE matched < m - 2", "rejected_by_bound": f"scored WHERE matched >= m - 2 AND ub <= {tau} - 1e-9",
        "candidates": f"({cand})", "after_frequency": f"({after})", **{f"cdf_{x}": f"({decided}) WHERE decision = '{x}'" for x in ("accept", "reject", "verify")}, "output": f"prob WHERE round(prob, 9) > {tau}",
        "false_positives": f"({decided}) LEFT JOIN prob USING (rid, sid) WHERE decision = 'verify' AND NOT coalesce(round(prob, 9) > {tau}, false)",
    }
    return " UNION ALL ".join(f"SELECT '{name}' AS stage, count(*) AS pairs FROM {source}" for name, source in rows.items())


def alone(tau: float) -> str:
    """(stage, pairs) that each filter by itself leaves, over STAGED."""
    rows = {
        "length": "lp", "qgram_count": "scored WHERE matched >= m - 2", "qgram_bound": f"scored WHERE matched >= m - 2 AND ub > {tau} - 1e-9", "frequency": f"freq WHERE fd <= 2 AND ub > {tau} - 1e-9",
        "cdf_upper": f"cdf WHERE NOT hi <= {tau} - 1e-9", "cdf_open": f"cdf WHERE NOT hi <= {tau} - 1e-9 AND NOT tight > {tau} + 1e-9",
    }
    return " UNION ALL ".join(f"SELECT '{name}' AS stage, count(*) AS pairs FROM {source}" for name, source in rows.items())


#: The published rule for the probability that an instance occurs: occurrences add up within a run of overlaps, less the
#: overlap's own probability where the instance borders itself there; runs are joined as independent.
PRINTED = f"""{RECURSIVE}{F1}, {spots(2, 3, "position_aware")}, occ AS (SELECT rid, l, x, size, start, substr(world.s, start, size) AS w, sum(p) AS p FROM spot JOIN world ON world.sid = rid GROUP BY ALL),
gap AS (SELECT *, start - lag(start) OVER (PARTITION BY rid, l, x, w ORDER BY start) AS step FROM occ),
lap AS (SELECT g.rid, l, x, w, start, any_value(g.p) AS p, any_value(step) AS step, any_value(size) AS size, sum(CASE WHEN step < size AND left(w, size - step) = right(w, size - step) AND substr(v.s, start, size - step) = left(w, size - step) THEN v.p ELSE 0 END) AS twice
 FROM gap g JOIN world v ON v.sid = g.rid GROUP BY ALL),
runs AS (SELECT *, sum(CASE WHEN step IS NULL OR step >= size THEN 1 ELSE 0 END) OVER (PARTITION BY rid, l, x, w ORDER BY start) AS run FROM lap),
summed AS (SELECT rid, l, x, w, run, sum(p - twice) AS p FROM runs GROUP BY ALL)
SELECT rid, l, x, w, round(1 - product(1 - p), 9) AS pr FROM summed GROUP BY ALL"""


def appended(times: int, cap: int) -> str:
    """CTEs world_t (sid, n, s, p) of F1's strings set after themselves, with ``cap`` uncertain places left."""
    t = f"_{times}"
    return f"""long{t} AS (SELECT u.sid, u.i + r * b.n AS i, u.c, u.p, b.n * {times + 1} AS n FROM u JOIN base b USING (sid), (SELECT unnest(range(0, {times + 1})) AS r)),
rank{t} AS (SELECT *, dense_rank() OVER (PARTITION BY sid, p < 1 ORDER BY i) AS nth, row_number() OVER (PARTITION BY sid, i ORDER BY p DESC, c) AS likely FROM long{t}),
cut{t} AS (SELECT sid, i, c, n, CASE WHEN p < 1 AND nth > {cap} THEN 1 ELSE p END AS p FROM rank{t} WHERE p = 1 OR nth <= {cap} OR likely = 1),
grown{t} AS (SELECT DISTINCT sid, n, CAST(0 AS BIGINT) AS i, '' AS s, CAST(1 AS DOUBLE) AS p FROM cut{t} UNION ALL SELECT g.sid, g.n, g.i + 1, g.s || k.c, g.p * k.p FROM grown{t} g JOIN cut{t} k ON k.sid = g.sid AND k.i = g.i + 1),
world{t} AS (SELECT sid, n, s, p FROM grown{t} WHERE i = n)"""


#: Trie nodes of S: all prefixes of its worlds; of prefixes with a prefix of R within two edits, the children; the distinct sets of such prefixes with their distances.
NODES = f"""{filtered(2, 3)}, unsure AS (SELECT sid AS rid, count(DISTINCT CASE WHEN p < 1 THEN i END) AS n_unc FROM u GROUP BY sid),
kept_pairs AS (SELECT rid, sid FROM packed JOIN unsure USING (rid) WHERE len(al) >= m - 2 AND CASE WHEN n_unc = 0 THEN {independent(2)} ELSE {safe(2)} END > 0.1 - 1e-9),
alts AS (SELECT sid, i, count(*) AS n FROM u GROUP BY ALL),
near_ AS (SELECT c.rid, c.sid, a.s, a.i, a.n, list(r.s || ' ' || levenshtein(a.s, r.s) ORDER BY r.s) AS seen FROM kept_pairs c JOIN w a ON a.sid = c.sid JOIN w r ON r.sid = c.rid WHERE levenshtein(a.s, r.s) <= 2 GROUP BY ALL)
SELECT 'trie_full' AS verifier, CAST((SELECT count(*) FROM kept_pairs c JOIN w ON w.sid = c.sid) AS BIGINT) AS nodes
UNION ALL SELECT 'trie_lazy', CAST((SELECT count(*) FROM kept_pairs) + (SELECT sum(alts.n) FROM near_ JOIN alts ON alts.sid = near_.sid AND alts.i = near_.i + 1 WHERE near_.i < near_.n) AS BIGINT)
UNION ALL SELECT 'merged', CAST((SELECT count(*) FROM kept_pairs) + (SELECT count(*) FROM (SELECT DISTINCT rid, sid, i, seen FROM near_ WHERE i > 0)) AS BIGINT)"""
