"""The same results as plain SQL over the raw tables, for another engine to recompute.

Only definitions are shared with the operators: every step is a common table expression of
its own, in integer arithmetic. ``chain`` strings steps together.
"""

from __future__ import annotations

from .functions.columns import P, hash_constants
from .schema import BETA, HEAD, KCOST, KCOST_ADJOINED
from .sources.keysets import SPREAD


def mix(x: str, salt: int) -> str:
    low, high, second, add, more = hash_constants(salt)
    t = f"((({x}) & {P}) * {low} + ((({x}) >> 31) & {P}) * {high} + {add}) % {P}"
    return f"((xor({t}, ({t}) >> 15) * {second} + {more}) % {P})"


def draw(x: str, salt: int) -> str:
    return f"(({mix(x, 2 * salt)} & {(1 << 30) - 1}) * {1 << 31} + {mix(x, 2 * salt + 1)})"


CENTS = "CAST(round({} * 100) AS BIGINT)"
KEYS = {
    "U_PRICE": f"SELECT {CENTS.format('l_extendedprice')} AS k FROM lineitem",
    "U64": f"SELECT CAST(((CAST(o_orderkey AS HUGEINT) * {SPREAD}) % 18446744073709551616) // 4 - 2305843009213693952 AS BIGINT) AS k FROM orders",
    "N_CLT": "SELECT (" + " + ".join(mix("o_orderkey", 100 + j) for j in range(12)) + ") * 20000000 AS k FROM orders",
    "T_EVENT": "SELECT epoch_us(ts) AS k FROM events",
    "C_SUPP": f"SELECT l_suppkey * 1000000000 + {CENTS.format('l_extendedprice')} AS k FROM lineitem",
    "C_NATION": "SELECT CAST(c_nationkey AS BIGINT) * 1000000000 + c_custkey AS k FROM customer",
    "H_OFFSET": "SELECT CAST(sum(n_chars) OVER (ORDER BY doc_id) AS BIGINT) AS k FROM documents",
    "S_LEN": "SELECT n_chars AS k FROM documents",
    "V_EVENT": f"SELECT {CENTS.format('value')} AS k FROM events",
    "D_ORDER": "SELECT l_orderkey AS k FROM lineitem",
    "J_PROP": "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) * 1000000000 + event_id AS k FROM events",
}


def keys(name: str) -> str:
    return f"keys AS (SELECT DISTINCT k FROM ({KEYS[name]}) WHERE k IS NOT NULL)"


DOMAIN = "dom AS (SELECT count(*) AS n, min(k) AS low, max(k) AS high FROM keys)"
GAPS = "gaps AS (SELECT k, lead(k) OVER (ORDER BY k) AS nxt, lead(k) OVER (ORDER BY k) - k AS gap FROM keys)"
HIST = "hist AS (SELECT gap, cnt, CAST(sum(cnt) OVER (ORDER BY gap DESC) AS BIGINT) AS cuts, CAST(sum(gap * cnt) OVER (ORDER BY gap DESC) AS BIGINT) AS cut_len FROM (SELECT gap, count(*) AS cnt FROM gaps WHERE gap IS NOT NULL GROUP BY gap))"


def universe(n: str, segs: str, inner: str, span: str, bpk: int | str, kcost: int, tau: str | float) -> str:
    left = f"({n} * {bpk} - ({segs}) * {kcost} - (({inner} + {BETA - 1}) // {BETA}) * {HEAD})"
    if tau != "ef":
        return f"least(greatest(CAST(trunc({left} / {float(tau)}) AS BIGINT), 0), {span})"
    m = f"greatest({inner}, 1)"
    return f"least({ef(left, m)}, {span})"


def ef(bits: str, n: str) -> str:
    """The largest universe for n positions in so many bits."""
    base = f"({n} + ({bits}) % {n})"
    return f"CASE WHEN {bits} > 0 AND {bits} // {n} >= 2 THEN {base} * (1::BIGINT << CAST(least({bits} // {n} - 2, 61 - length(bin({base}))) AS INT)) ELSE 0 END"


def choice(bpk: int, tau: str | float = "ef", kcost: int = KCOST) -> str:
    u = universe("n", "cuts + 1", "greatest(n - 2 * (cuts + 1), 0)", "len", bpk, kcost, tau)
    return f"""cand AS (SELECT cuts, threshold, n, high - low - cut_len AS len FROM (SELECT cuts, gap AS threshold, cut_len FROM hist UNION ALL SELECT 0, NULL, 0), dom),
costs AS (SELECT cuts, threshold, CASE WHEN n * {bpk} >= (cuts + 1) * {kcost} AND len = 0 THEN 0.0 WHEN {u} > 0 THEN CAST(len AS DOUBLE) * CAST(len AS DOUBLE) / CAST({u} AS DOUBLE) END AS cost FROM cand),
choice AS (SELECT cuts, threshold, cost FROM costs ORDER BY cost IS NULL, cost, cuts LIMIT 1)"""


def segments(bpk: int, assign: str = "by_length", tau: str | float = "ef", kcost: int = KCOST) -> str:
    u = universe("tn", "m", "ti", "tl", bpk, kcost, tau)
    share = {"by_length": "CAST(CAST(uni AS HUGEINT) * (e - b) // greatest(tot, 1) AS BIGINT)", "equal": "uni // greatest(tot1, 1)", "by_workload": "CAST(CAST(uni AS HUGEINT) * wt // greatest(totw, 1) AS BIGINT)"}[assign]
    # ranges of q strictly inside each segment, and the root of their number times the length
    massed = "" if assign != "by_workload" else """seg_m AS (SELECT s.seg_id, count(*) AS nq FROM q ASOF JOIN seg0 s ON q.l >= s.b WHERE q.l > s.b AND q.r < s.e GROUP BY s.seg_id),
segw AS (SELECT seg0.*, CAST(CASE WHEN n_inner > 0 THEN floor(sqrt(CAST(coalesce(nq, 0) * (e - b) AS DOUBLE)) * 1024) ELSE 0 END AS BIGINT) AS wt FROM seg0 LEFT JOIN seg_m USING (seg_id)),
"""
    src = "segw" if massed else "(SELECT *, 0 AS wt FROM seg0)"
    return f"""cutk AS (SELECT k, CAST(sum(CASE WHEN gap >= (SELECT threshold FROM choice) THEN 1 ELSE 0 END) OVER (ORDER BY k) AS BIGINT) AS seg_id FROM (SELECT k, k - lag(k) OVER (ORDER BY k) AS gap FROM keys)),
seg0 AS (SELECT seg_id, min(k) AS b, max(k) AS e, count(*) AS n_keys, greatest(count(*) - 2, 0) AS n_inner FROM cutk GROUP BY seg_id),
{massed}seg1 AS (SELECT *, CAST(sum(wt) OVER () AS HUGEINT) AS totw, CAST(sum(n_keys) OVER () AS BIGINT) AS tn, count(*) OVER () AS m, CAST(sum(n_inner) OVER () AS BIGINT) AS ti, CAST(sum(e - b) OVER () AS BIGINT) AS tl,
  CAST(sum(CASE WHEN n_inner > 0 THEN e - b ELSE 0 END) OVER () AS BIGINT) AS tot, sum(CASE WHEN n_inner > 0 THEN 1 ELSE 0 END) OVER () AS tot1 FROM {src}),
seg2 AS (SELECT *, {u} AS uni FROM seg1),
seg3 AS (SELECT *, CAST(CASE WHEN n_inner > 0 AND uni > 0 THEN least(greatest({share}, 1), e - b) ELSE 0 END AS BIGINT) AS alpha FROM seg2),
segs AS (SELECT seg_id, b, e, n_keys, n_inner, alpha, CAST(coalesce(sum(alpha) OVER (ORDER BY seg_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS off FROM seg3)"""


def project(u: str) -> str:
    return f"off + least(greatest(CAST(CAST(alpha AS HUGEINT) * ({u} - b) // (e - b) AS BIGINT), 0), alpha - 1)"


POSITIONS = f"pos AS (SELECT {project('k')} AS p, count(*) AS cnt FROM cutk JOIN segs USING (seg_id) WHERE alpha > 0 AND k > b AND k < e GROUP BY 1)"


def queries(kind: str, longest: int, distance: int = 1_024) -> str:
    """Workload by name; ``real`` needs ``keys`` made by :func:`real_keys`."""
    length = lambda salt: "0" if longest == 0 else f"1 + {mix('k', salt)} % {longest}"
    if kind == "uniform":
        return f"q AS (SELECT k AS qid, l, l + {length(41)} AS r FROM (SELECT k, low + {draw('k', 1)} % greatest(1, high - low - {longest}) AS l FROM keys, dom))"
    if kind == "correlated":
        return f"q AS (SELECT k AS qid, l, l + {length(42)} AS r FROM (SELECT k, k + 1 + {mix('k', 22)} % {distance} AS l FROM keys))"
    return f"q AS (SELECT k AS qid, k AS l, k + {length(43)} AS r FROM allk WHERE {mix('k', 31)} % 11 = 0)"


def real_keys(name: str) -> str:
    return keys(name).replace("keys AS", "allk AS", 1) + f", keys AS (SELECT k FROM allk WHERE {mix('k', 31)} % 11 <> 0)"


TRUTH = "truth AS (SELECT q.qid, coalesce(a.k <= q.r, false) AS nonempty FROM q ASOF LEFT JOIN keys a ON q.l <= a.k)"
ANSWERS = f"""loc AS (SELECT q.qid, q.l, q.r, s.*, n.b AS nxt FROM q ASOF LEFT JOIN segs s ON q.l >= s.b LEFT JOIN segs n ON n.seg_id = s.seg_id + 1),
why AS (SELECT *, CASE WHEN b IS NULL THEN CASE WHEN r < (SELECT low FROM dom) THEN 'outside' ELSE 'boundary' END
  WHEN l > e AND nxt IS NULL THEN 'outside' WHEN l > e AND r < nxt THEN 'gap' WHEN NOT (l > b AND r < e) THEN 'boundary'
  WHEN n_inner = 0 THEN 'bare' WHEN alpha = 0 THEN 'full' ELSE 'open' END AS reason FROM loc),
ends AS (SELECT qid, {project('l')} AS pl, {project('r')} AS pr FROM why WHERE reason = 'open'),
tested AS (SELECT qid, coalesce(pos.p <= pr, false) AS hit FROM ends ASOF LEFT JOIN pos ON ends.pl <= pos.p),
ans AS (SELECT qid, reason IN ('boundary', 'full') AS maybe, reason FROM why WHERE reason <> 'open'
  UNION ALL SELECT qid, hit, CASE WHEN hit THEN 'bit' ELSE 'clear' END FROM tested)"""

FPR = """CAST(count(*) FILTER (WHERE NOT nonempty) AS BIGINT) AS n_neg, CAST(count(*) FILTER (WHERE NOT nonempty AND maybe) AS BIGINT) AS fp,
CAST(count(*) FILTER (WHERE nonempty AND NOT maybe) AS BIGINT) AS fn,
CAST(count(*) FILTER (WHERE NOT nonempty AND maybe) * 1000000 // greatest(count(*) FILTER (WHERE NOT nonempty), 1) AS BIGINT) AS fpr_ppm FROM truth JOIN ans USING (qid)"""


def adjoined(bpk: int, per: int = 100, kcost: int = KCOST_ADJOINED) -> str:
    """Intervals as ``segs`` (shared ends), all keys mapped, two projections a query: ends in ``ans``."""
    left = f"(n * {bpk} - m * {kcost} - ((n + {BETA - 1}) // {BETA}) * {HEAD})"
    uni = f"least({ef(left, 'n')}, sp)"
    look = lambda side: f"SELECT z.qid, {project('z.' + side)} AS p{side} FROM z ASOF JOIN segs ON z.{side} >= segs.b"
    return f"""rk AS (SELECT k, (row_number() OVER (ORDER BY k) - 1) // {per} AS seg_id FROM keys),
iv AS (SELECT seg_id, min(k) AS b, max(k) AS top, count(*) AS n_keys FROM rk GROUP BY seg_id),
iw AS (SELECT seg_id, b, coalesce(lead(b) OVER (ORDER BY seg_id), greatest(top, b + 1)) AS e, n_keys, CAST(sum(n_keys) OVER () AS BIGINT) AS n, count(*) OVER () AS m FROM iv),
ix AS (SELECT *, max(e) OVER () - min(b) OVER () AS sp FROM iw),
iy AS (SELECT seg_id, b, greatest(e, b + 1) AS e, n_keys, CAST(greatest({uni} // m, 1) AS BIGINT) AS alpha FROM ix),
segs AS (SELECT *, CAST(coalesce(sum(alpha) OVER (ORDER BY seg_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS off FROM iy),
pos AS (SELECT {project('k')} AS p, count(*) AS cnt FROM rk JOIN segs USING (seg_id) GROUP BY 1),
z AS (SELECT qid, greatest(l, low) AS l, least(r, high) AS r FROM q, dom WHERE r >= low AND l <= high),
el AS ({look('l')}), er AS ({look('r')}),
ends AS (SELECT qid, pl, pr FROM el JOIN er USING (qid)),
tested AS (SELECT qid, coalesce(pos.p <= pr, false) AS hit FROM ends ASOF LEFT JOIN pos ON ends.pl <= pos.p),
ans AS (SELECT qid, false AS maybe, 'outside' AS reason FROM q, dom WHERE r < low OR l > high
  UNION ALL SELECT qid, hit, CASE WHEN hit THEN 'bit' ELSE 'clear' END FROM tested)"""


def batches(beta: int = BETA) -> str:
    return f"""bat AS (SELECT bid, min(p) AS first_pos, max(p) AS last_pos, count(*) AS n FROM (SELECT p, (row_number() OVER (ORDER BY p) - 1) // {beta} AS bid FROM pos) GROUP BY bid),
sized AS (SELECT *, CASE WHEN (last_pos - first_pos + 1) // n >= 1 THEN length(bin((last_pos - first_pos + 1) // n)) - 1 ELSE 0 END AS low FROM bat),
coded AS (SELECT *, n * low + n + ((last_pos - first_pos + 1) >> low) + 1 AS bits FROM sized)"""


def chain(*parts: str) -> str:
    return "WITH " + ",\n".join(parts[:-1]) + "\n" + parts[-1]


def filter_sql(name: str, bpk: int, assign: str = "by_length", tau: str | float = "ef") -> list[str]:
    return [keys(name), DOMAIN, GAPS, HIST, choice(bpk, tau), segments(bpk, assign, tau), POSITIONS]


# ------------------------------------------------------------------ prefix filters

WIDTH = "w AS (SELECT length(bin(high - low)) AS w, low FROM dom)"
CLIPPED = "z AS (SELECT qid, greatest(l, low) - low AS cl, least(r, high) - low AS cr FROM q, dom WHERE r >= low AND l <= high)"
_LCP = "CASE WHEN xor(c, {0}) = 0 THEN w ELSE w - length(bin(xor(c, {0}))) END"


def trie(bpk: int | None, suffix: int = 0) -> str:
    """Leaves ``lf`` (b, depth, width): with a budget, cut off or lengthened to it; without, plain."""
    fit = f"""cap AS (SELECT coalesce(max(t), 1) AS cap FROM (SELECT t, 2 * sum(greatest(0, least(depth, t) - l0)) AS b FROM dp, (SELECT unnest(range(1, 65)) AS t) WHERE t <= w GROUP BY t) WHERE b <= (SELECT n * {bpk} FROM dom)),
fit AS (SELECT cap, CASE WHEN cap = (SELECT w FROM w) THEN least(cap, greatest(0, ((SELECT n * {bpk} FROM dom) - (SELECT 2 * sum(greatest(0, depth - l0)) FROM dp)) // (SELECT n FROM dom))) ELSE 0 END AS s FROM cap)""" if bpk else f"fit AS (SELECT w AS cap, {suffix} AS s FROM w)"
    return f"""{WIDTH}, c AS (SELECT k - low AS c, w.w FROM keys, w),
nb AS (SELECT *, lag(c) OVER (ORDER BY c) AS p, lead(c) OVER (ORDER BY c) AS x FROM c),
dp AS (SELECT c, w, coalesce({_LCP.format('p')}, 0) AS l0, least(1 + greatest(coalesce({_LCP.format('p')}, 0), coalesce({_LCP.format('x')}, 0)), w) AS depth FROM nb),
{fit},
dq AS (SELECT c, w, CAST(least(least(depth, cap) + s, w) AS INT) AS depth FROM dp, fit),
lf AS (SELECT DISTINCT (c >> CAST(w - depth AS INT)) << CAST(w - depth AS INT) AS b, depth, (1::BIGINT << CAST(w - depth AS INT)) AS width FROM dq)"""


TRIE_ANSWERS = f"{CLIPPED}, ans AS (SELECT qid, coalesce(hit, false) AS maybe FROM q LEFT JOIN (SELECT z.qid, lf.b + lf.width - 1 >= z.cl AS hit FROM z ASOF JOIN lf ON z.cr >= lf.b) USING (qid))"


def slots(x: str, h: str, size: str, salt: int = 0) -> str:
    return f"list_distinct(list_transform(range(0, CAST({h} AS BIGINT)), lambda i: ({mix(x, 50 + 2 * salt)} + {mix(x, 51 + 2 * salt)} * i) % {size}))"


def hash_count(size: str, n: str) -> str:
    return f"greatest(1, least(16, CAST(round(0.693 * ({size}) / greatest({n}, 1)) AS BIGINT)))"


def bloom_level(tag: str, drop: str, size: str, salt: int, source: str, before: str | None) -> str:
    """``p<tag>``: of the prefixes that ``source`` spells out without ``drop`` bits, those that the level's filter passes."""
    spelled = f"SELECT qid, cl, cr, unnest(range(cl >> CAST({drop} AS INT), (cr >> CAST({drop} AS INT)) + 1)) AS x FROM {source}" if before is None else f"SELECT qid, cl, cr, unnest(range(greatest(x * 2, cl >> CAST({drop} AS INT)), least(x * 2 + 1, cr >> CAST({drop} AS INT)) + 1)) AS x FROM {source}"
    return f"""e{tag} AS (SELECT DISTINCT (k - low) >> CAST({drop} AS INT) AS x FROM keys, dom), s{tag} AS (SELECT {size} AS size, {hash_count(size, f'(SELECT count(*) FROM e{tag})')} AS h FROM dom),
b{tag} AS (SELECT DISTINCT unnest({slots('x', 'h', 'size', salt)}) AS slot FROM e{tag}, s{tag}),
a{tag} AS ({spelled}),
u{tag} AS (SELECT x, count(*) = any_value(want) AS ok FROM (SELECT x, unnest(sl) AS slot, len(sl) AS want FROM (SELECT x, {slots('x', 'h', 'size', salt)} AS sl FROM (SELECT DISTINCT x FROM a{tag}), s{tag})) SEMI JOIN b{tag} USING (slot) GROUP BY x),
p{tag} AS (SELECT a{tag}.* FROM a{tag} JOIN u{tag} USING (x) WHERE ok)"""


def stack_bloom(bpk: int, longest: int, weights: str = "long_first") -> str:
    """Levels without 5, 4, ... 0 bits for ranges up to 32; answers."""
    n = max(0, (longest - 1).bit_length()) + 1
    share = [2**i if weights == "long_first" else 1 for i in range(n)]
    parts, source = [CLIPPED], "z"
    for i, s in enumerate(share):
        parts.append(bloom_level(str(i), str(n - 1 - i), f"greatest(8, n * {bpk} * {s} // {sum(share)})", n - 1 - i, source, None if i == 0 else source))
        source = f"p{i}"
    return ",\n".join(parts) + f",\nans AS (SELECT qid, qid IN (SELECT qid FROM {source}) AS maybe FROM q)"


def half_bloom(bpk: int) -> str:
    """A Bloom filter over the first half of the bits of each key."""
    return f"{WIDTH}, {CLIPPED},\n" + bloom_level("0", "((SELECT w - w // 2 FROM w))", f"n * {bpk}", 0, "z", None) + ",\nans AS (SELECT qid, qid IN (SELECT qid FROM p0) AS maybe FROM q)"


def point_bloom(bpk: int) -> str:
    return f"z AS (SELECT qid, l - low AS cl, l - low AS cr FROM q, dom WHERE l BETWEEN low AND high),\n" + bloom_level("0", "0", f"n * {bpk}", 0, "z", None) + ",\nans AS (SELECT qid, qid IN (SELECT qid FROM p0) AS maybe FROM q)"
