"""DuckDB SQL for every query that SQL can express, with the same directions as literals."""

from __future__ import annotations

import math

import numpy as np

from sketchnn.operators.baselines.common import draw
from sketchnn.operators.features import BIGRAMS, FIRST_MONTH, MONTHS
from sketchnn.plans.projection import gaussian_directions
from sketchnn.queries import D, DOCS_CAP, GRID, HASHES, M, SEED, WIDTH

# Fixed values for 6 dimensions, worked out apart from the library in 40-digit decimals: the cap as a share of n and
# the stop test's x by ratio, and the law's inverse by probability.
SHARE = {4.0: 0.0024181567958170337, 2.0: 0.0990787264344327, 1.2: 0.7880799798639241}
X_STAR = {4.0: 2.9179974797032613, 2.0: 3.127294691130614, 1.2: 4.721448615865347}
X_OF = {0.3: 3.827551588254125, 0.42: 4.7214710374577855, 0.5: 5.348120627447121, 0.7: 7.231135331731981, 0.709: 7.334700726257694, 0.9: 10.64464067566842, 0.99: 16.81189382977093, 0.997: 19.804652358849605}
# Tightened caps at ratio 4 for 1 to 24 dimensions, in 50-digit decimals apart from the library.
TIGHT = [0.35621749610447595, 0.12117387437304843, 0.04397897733006995, 0.016461877039771432, 0.006272964844620838, 0.0024181567958170337, 0.0009396834626439913, 0.0003673028069682569,
         0.00014421036756745158, 5.681644471242489e-05, 2.2446735307654766e-05, 8.888110846894838e-06, 3.525922710680361e-06, 1.4009138893266541e-06, 5.573417026012193e-07, 2.2198307685521213e-07,
         8.84990975805224e-08, 3.531204974115502e-08, 1.4100223420104976e-08, 5.6339030219116164e-09, 2.252373171977867e-09, 9.009300451201935e-10, 3.6052687226869334e-10, 1.4433093500720478e-10]
#: The same of the worked example: 2 dimensions at .1809.
X_TOY = 0.3990982049211614
# Fixed values of collision counting by ratio: hashes, threshold, threshold at 0.8 of its bound, step; and its share of false positives.
COUNTS, BETA = {4.0: (215, 69, 55, 2), 9.0: (115, 35, 28, 3)}, 0.00242
KS = "[1, 10, 20, 30, 40, 50, 60, 70, 80, 90, 100]"
MOST_K = 100


def _list(row: np.ndarray) -> str:
    return "[" + ",".join(repr(float(x)) for x in row) + "]::DOUBLE[]"


def _sum_squares(pairs: list[str]) -> str:
    return " + ".join(f"({a} - {b}) * ({a} - {b})" for a, b in pairs)


# v: distinct vectors; h: held-out queries; b: base.
_HOLD = """
h AS (SELECT id AS qid, vec AS qvec FROM v ORDER BY md5(id::VARCHAR), id LIMIT (SELECT least(100, count(*) // 5) FROM v)),
b AS (SELECT * FROM v WHERE id NOT IN (SELECT qid FROM h))"""
_EMBEDDINGS = f"""
v AS (SELECT min(vec_id) AS id, vec FROM (SELECT vec_id, embedding::DOUBLE[] AS vec FROM embeddings) GROUP BY vec),{_HOLD}"""
_CODE = "CASE WHEN c BETWEEN 'a' AND 'z' AND strlen(c) = 1 THEN ascii(c) - 97 WHEN c BETWEEN '0' AND '9' AND strlen(c) = 1 THEN ascii(c) - 22 ELSE 36 END"


def _cells(source: str, id_col: str) -> str:
    """CTEs ending in cells(id, i, x) of a table's texts."""
    return f"""
codes AS (SELECT {id_col} AS id, list_transform(list_filter(string_split(lower(text), ''), lambda c: c <> ''), lambda c: ({_CODE})::INT) AS c FROM {source} WHERE text IS NOT NULL),
cells AS (SELECT id, i, count(*)::DOUBLE AS x FROM (SELECT id, unnest(list_transform(range(1, len(c)), lambda k: c[k] * 37 + c[k + 1])) AS i FROM codes WHERE len(c) > 1) GROUP BY ALL)"""


_PROFILES = f"""
kinds AS (SELECT list(DISTINCT event_type ORDER BY event_type) AS kinds FROM events),
cells AS (SELECT user_id AS id, ((list_position(kinds, event_type) - 1) * 24 + hour(ts))::BIGINT AS i, count(*)::DOUBLE AS x FROM events, kinds GROUP BY ALL),
v AS (
  SELECT min(id) AS id, vec FROM (
    SELECT d.id, list(coalesce(x, 0.0) ORDER BY g.i) AS vec
    FROM (SELECT DISTINCT user_id AS id FROM events) d CROSS JOIN (SELECT unnest(range(120)) AS i) g LEFT JOIN cells ON cells.id = d.id AND cells.i = g.i GROUP BY d.id
  ) GROUP BY vec
),{_HOLD}"""
_DOCUMENTS = f"""{_cells("documents", "doc_id")},
v AS (
  SELECT min(id) AS id, vec FROM (
    SELECT d.id, list(coalesce(x, 0.0) ORDER BY g.i) AS vec
    FROM (SELECT doc_id AS id FROM documents) d CROSS JOIN (SELECT unnest(range({BIGRAMS})) AS i) g LEFT JOIN cells ON cells.id = d.id AND cells.i = g.i GROUP BY d.id
  ) GROUP BY vec
),{_HOLD}"""


def _sketches(d: int = D, seed: int = SEED, suffix: str = "") -> str:
    """s: base with s0..; q: queries with q0..; p: pairs with delta2 and dist2."""
    turn = gaussian_directions(d, M, seed)
    s = ", ".join(f"list_inner_product(vec, {_list(turn[j])}) AS s{j}" for j in range(M))
    q = ", ".join(f"list_inner_product(qvec, {_list(turn[j])}) AS q{j}" for j in range(M))
    gap = _sum_squares([(f"s{j}", f"q{j}") for j in range(M)])
    return f"""
s{suffix} AS (SELECT id, vec, {s} FROM b),
q{suffix} AS (SELECT qid, qvec, {q} FROM h),
p{suffix} AS (SELECT qid, id, {gap} AS delta2, power(list_distance(vec, qvec), 2) AS dist2 FROM s{suffix}, q{suffix})"""


_PAIRS = f"WITH {_EMBEDDINGS}, {_sketches()}"


def _cap(fraction: float, k: int) -> str:
    n = "(SELECT count(*) FROM b)"
    return f"least({n}, least({n}, greatest(1, ceil({fraction!r} * {n})))::BIGINT + {k - 1})"


def _walk(head: str, k: int, c: float, x_star: float, cap: str) -> str:
    """The walk by windows: the k-th best before and with each row, the first failing test, the k best of what was fetched."""
    order = "PARTITION BY qid ORDER BY delta2, id"
    best = "min(dist2)" if k == 1 else "list(dist2)"
    kth = (lambda x: x) if k == 1 else (lambda x: f"list_sort({x})[{k}]")
    return f"""{head},
r AS (SELECT *, row_number() OVER ({order}) AS pos FROM p),
t AS (
  SELECT *, {kth(f"{best} OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)")} AS was,
    {kth(f"{best} OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)")} AS best FROM r WHERE pos <= {cap}
), e AS (
  SELECT *, min(CASE WHEN {c * c!r} * delta2 > {x_star!r} * was THEN 2 * pos
    WHEN (was IS NULL OR dist2 < was) AND {c * c!r} * delta2 > {x_star!r} * best THEN 2 * pos + 1 END) OVER (PARTITION BY qid) AS event FROM t
), f AS (SELECT *, count(*) OVER (PARTITION BY qid) AS fetched, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) AS rank FROM e WHERE event IS NULL OR 2 * pos < event)
SELECT qid, rank::INT AS rank, id, round(sqrt(dist2), 6) AS dist,
  CASE WHEN event % 2 = 0 THEN 'confidence_pre' WHEN event % 2 = 1 THEN 'confidence_post'
    WHEN fetched >= (SELECT count(*) FROM b) THEN 'exhausted' ELSE 'cap' END AS stop_reason, fetched AS points_fetched
FROM f WHERE rank <= {k}"""


def _capped(k: int, c: float) -> str:
    cap = _cap(SHARE[c], k)
    return f"""{_PAIRS},
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p),
f AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) AS rank FROM r WHERE pos <= {cap})
SELECT qid, rank::INT AS rank, id, round(sqrt(dist2), 6) AS dist, 'cap' AS stop_reason, {cap} AS points_fetched FROM f WHERE rank <= {k}"""


def _knn(k: int, base: str = "b", head: str = f"WITH {_EMBEDDINGS}") -> str:
    return f"""{head},
f AS (SELECT qid, id, list_distance(vec, qvec) AS d, row_number() OVER (PARTITION BY qid ORDER BY list_distance(vec, qvec), id) AS rank FROM {base} x, h)
SELECT qid, rank::INT AS rank, id, round(d, 6) AS dist FROM f WHERE rank <= {k}"""


def _dual(k: int, c: float, c_walk: float | None = None, limit: int | None = None) -> str:
    cap = _cap(SHARE[c], k)
    return _walk(_PAIRS, k, c_walk or c, X_STAR[c], f"least({cap}, {limit})" if limit else cap)


def _values(rows: list[tuple]) -> str:
    text = lambda x: "NULL" if x is None else f"'{x}'" if isinstance(x, str) else f"{x!r}::DOUBLE" if isinstance(x, float) else repr(x)
    return ", ".join("(" + ", ".join(map(text, r)) + ")" for r in rows)


# g: distinct vectors of each label.
_LABELS = "g AS (SELECT label, count(DISTINCT embedding) AS n FROM embeddings GROUP BY label HAVING count(DISTINCT embedding) > 0)"


def _plans() -> str:
    # Ratio, wished cap, dimensions, tightened cap (worked out apart from the library in 50-digit decimals) and confidence, as published or checked by hand.
    rows = [(4.0, 0.005, 6, 0.0024181567958170337, 0.1809), (9.0, 0.005, 3, 0.004047573517775524, 0.2551), (3.0, 0.005, 8, 0.0031044815879417006, 0.167), (2.0, 0.005, 15, 0.004888712466569482, 0.151),
            (1.5, 0.005, 38, 0.004630385001106437, 0.1411), (4.0, 0.05, 3, 0.04397897733006995, 0.265), (2.0, 0.1, 6, 0.0990787264344327, 0.2073), (4.0, 0.0005, 8, 0.0003673028069682569, 0.1629)]
    return f"""WITH {_LABELS}
SELECT label, n, c, asked, m, round(share, 6) AS cap_fraction, greatest(1, least(n, ceil(share * n)))::INT AS cap, confidence FROM g, (VALUES {_values(rows)}) t(c, asked, m, share, confidence)"""


def _toy() -> str:
    x, (a, b) = repr(X_TOY), gaussian_directions(D, 2, SEED)
    return f"""
WITH {_EMBEDDINGS}, p AS (SELECT qid, id, power(list_inner_product(vec, {_list(a)}) - list_inner_product(qvec, {_list(a)}), 2) + power(list_inner_product(vec, {_list(b)}) - list_inner_product(qvec, {_list(b)}), 2) AS delta2, power(list_distance(vec, qvec), 2) AS dist2 FROM b, h),
r AS (SELECT *, row_number() OVER w AS pos, min(dist2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS was, min(dist2) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS best FROM p WINDOW w AS (PARTITION BY qid ORDER BY delta2, id))
SELECT qid, pos::INT AS pos, id, round(delta2, 6) AS delta2, round(dist2, 6) AS dist2, round(1 - exp(-2 * delta2 / coalesce(was, best)), 4) AS confidence,
  coalesce(4 * delta2 > {x} * was, false) AS stops_before, (was IS NULL OR dist2 < was) AND 4 * delta2 > {x} * best AS stops_after FROM r WHERE pos <= 3"""


def _hash_rows(table: str, id_col: str, vec: str) -> str:
    a, o = draw(HASHES, D, WIDTH, 7)
    buckets = ", ".join(f"floor((list_inner_product({vec}, {_list(a[j])}) + {float(o[j])!r}) / {WIDTH!r})::BIGINT" for j in range(HASHES))
    return f"SELECT {id_col}, unnest([{buckets}]) AS bucket, unnest(range({HASHES})) AS j FROM {table}"


def _profiles(window: str) -> str:
    if window == "session":
        return """
WITH g AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
n AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS session FROM g)
SELECT user_id, min(ts) AS start, max(ts) + INTERVAL 30 MINUTE AS "end", count(*) AS n, round(sum(value), 4) AS total FROM n GROUP BY user_id, session"""
    starts = "[time_bucket(INTERVAL 1 DAY, ts)]" if window == "tumbling" else "list_transform(range(4), lambda i: time_bucket(INTERVAL 6 HOUR, ts) - to_hours(6 * i))"
    return f"""
WITH w AS (SELECT user_id, value, unnest({starts}) AS start FROM events)
SELECT user_id, start, start + INTERVAL 1 DAY AS "end", count(*) AS n, round(sum(value), 4) AS total FROM w GROUP BY user_id, start"""


def _buckets(a: np.ndarray, o: np.ndarray, width: float, vec: str) -> str:
    """List of floor((a . v + o) / width) over all hashes."""
    return "[" + ", ".join(f"floor((list_inner_product({vec}, {_list(a[j])}) + {float(o[j])!r}) / {width!r})::BIGINT" for j in range(len(o))) + "]"


_BEST = """
SELECT qid, rank::INT AS rank, id, round(d, 6) AS dist, points_fetched FROM (
  SELECT qid, id, d, row_number() OVER (PARTITION BY qid ORDER BY d, id) AS rank, count(*) OVER (PARTITION BY qid) AS points_fetched FROM f
) WHERE rank <= 10"""


# ---- the baselines, with their hashes worked out in SQL --------------------------------------

_UNIT = "((('0x' || substr({m}, {at}, 12))::BIGINT + 0.5) / 281474976710656.0)"


def _hashes(seed: str, d: int) -> tuple[str, str]:
    """SQL of hash j's direction and offset share under a seed."""
    mark = f"md5(({seed})::VARCHAR || ':' || j::VARCHAR || ':' || i::VARCHAR)"
    normal = f"sqrt(-2 * ln({_UNIT.format(m=mark, at=1)})) * cos(2 * pi() * {_UNIT.format(m=mark, at=13)})"
    own = f"md5(({seed})::VARCHAR || ':' || j::VARCHAR)"
    return f"list_transform(range({d}), lambda i: {normal})", _UNIT.format(m=own, at=1)


_SCALED = """
z AS (SELECT quantile_cont(d, 0.5) AS r FROM (SELECT qid, min(list_distance(vec, qvec)) AS d FROM b, h GROUP BY qid)),
bs AS (SELECT id, list_transform(vec, lambda v: v / r) AS vec FROM b, z), hs AS (SELECT qid, list_transform(qvec, lambda v: v / r) AS qvec FROM h, z)"""


def _counting(t: str, d: int, c: float, relaxed: bool, ks: str = KS) -> str:
    """CTEs ending in {t}a(k, qid, rank, id, d, fetched, level). A pair's level is the threshold-th least of the levels at which its hashes' buckets merge."""
    hashes, full, less, step = COUNTS[c]
    way, share = _hashes("7", d)
    merged = "CASE WHEN x.u = y.u THEN 0 " + " ".join(f"WHEN x.u // {step**e} = y.u // {step**e} THEN {e}" for e in range(1, 24 if step == 2 else 16)) + " END"
    return f"""
{t}g AS (SELECT j, {way} AS a, {share} AS o FROM (SELECT unnest(range({hashes})) AS j)),
{t}x AS (SELECT id, j, o, list_inner_product(vec, a) AS x FROM bs, {t}g), {t}y AS (SELECT qid, j, o, list_inner_product(qvec, a) AS x FROM hs, {t}g),
{t}r AS (SELECT lo, ceil(ln(greatest(1.0, hi - lo)) / ln({step}) - 1e-12)::INT AS top FROM (SELECT min(x) AS lo, max(x) AS hi FROM (SELECT x FROM {t}x UNION ALL SELECT x FROM {t}y))),
{t}p AS (SELECT qid, id, list_sort(list({merged}))[{less if relaxed else full}] AS level
  FROM (SELECT id, j, floor(x - lo + o * power({step}, top))::BIGINT AS u FROM {t}x, {t}r) x JOIN (SELECT qid, j, floor(x - lo + o * power({step}, top))::BIGINT AS u FROM {t}y, {t}r) y USING (j) GROUP BY qid, id),
{t}e AS (SELECT {t}p.*, list_distance(vec, qvec) AS d FROM {t}p JOIN bs USING (id) JOIN hs USING (qid)),
{t}l AS (SELECT qid, lv, count(*) FILTER (level <= lv AND d <= power({step}, lv + 1)) AS inside, count(*) FILTER (level <= lv) AS seen FROM {t}e, (SELECT unnest(range(top + 2)) AS lv, top FROM {t}r) GROUP BY qid, lv),
{t}k AS (SELECT unnest({ks}) AS k), {t}m AS (SELECT k, k + ceil({BETA!r} * (SELECT count(*) FROM b))::BIGINT AS most FROM {t}k),
{t}s AS (SELECT k, most, qid, coalesce(min(lv) FILTER (inside >= k OR seen >= most), max(lv)) AS stop FROM {t}l, {t}m GROUP BY k, most, qid),
{t}f AS (SELECT k, qid, id, d, stop FROM {t}e JOIN {t}s USING (qid) WHERE level <= stop QUALIFY row_number() OVER (PARTITION BY k, qid ORDER BY level, id) <= most),
{t}a AS (SELECT k, qid, row_number() OVER w AS rank, id, d, count(*) OVER (PARTITION BY k, qid) AS fetched, stop AS level FROM {t}f WINDOW w AS (PARTITION BY k, qid ORDER BY d, id) QUALIFY row_number() OVER w <= k)"""


def _forest(t: str, d: int, page_words: int, ks: str = KS, most_k: int = MOST_K) -> str:
    """CTEs ending in {t}a(k, qid, rank, id, d, fetched, stop). A prefix of v bits stands for a cell of side 2^(u - v // 19); the walk ends once the k-th best is within twice the cell shared by the next row."""
    way, share = _hashes("11 + tree", d)
    key = "string_agg(((h >> p) & 1)::VARCHAR, '' ORDER BY p DESC, j)"
    common = "list_reduce([0, 512, 256, 128, 64, 32, 16, 8, 4, 2, 1], lambda known, more: CASE WHEN known + more <= length(key) AND left(key, known + more) = left(qkey, known + more) THEN known + more ELSE known END)"
    side = lambda op, order: f"SELECT qid, id, key, qkey FROM {t}b JOIN {t}q USING (tree), {t}c WHERE key {op} qkey QUALIFY row_number() OVER (PARTITION BY qid, tree ORDER BY {order}) <= reach"
    return f"""
{t}n AS (SELECT ceil(sqrt(count(*) * {d} / {page_words}.0))::BIGINT AS trees FROM b),
{t}g AS (SELECT tree, j, {way} AS a, {share} AS o FROM (SELECT unnest(range(trees)) AS tree FROM {t}n), (SELECT unnest(range(19)) AS j)),
{t}x AS (SELECT id, tree, j, o, list_inner_product(vec, a) AS x FROM bs, {t}g), {t}y AS (SELECT qid, tree, j, o, list_inner_product(qvec, a) AS x FROM hs, {t}g),
{t}r AS (SELECT lo, greatest(1, ceil(log2(greatest(1.0, hi - lo))))::INT + 1 AS u FROM (SELECT min(x) AS lo, max(x) AS hi FROM (SELECT x FROM {t}x UNION ALL SELECT x FROM {t}y))),
{t}b AS (SELECT id, tree, {key} AS key FROM (SELECT id, tree, j, floor(x - lo + o * power(2, u - 1))::BIGINT AS h, unnest(range(u)) AS p FROM {t}x, {t}r) GROUP BY id, tree),
{t}q AS (SELECT qid, tree, {key} AS qkey FROM (SELECT qid, tree, j, floor(x - lo + o * power(2, u - 1))::BIGINT AS h, unnest(range(u)) AS p FROM {t}y, {t}r) GROUP BY qid, tree),
{t}k AS (SELECT k, greatest(k, ceil(4.0 * {page_words} * trees / {d}))::BIGINT AS budget, trees FROM (SELECT unnest({ks}) AS k), {t}n),
{t}c AS (SELECT max(greatest(1, ceil(budget / (2.0 * trees)) + k)) AS reach, max(budget) AS most FROM {t}k),
{t}v AS (SELECT qid, id, max({common}) AS v FROM ({side('<=', 'key DESC, id DESC')} UNION ALL {side('>', 'key, id')}) GROUP BY qid, id),
{t}w AS (SELECT qid, id, row_number() OVER o AS pos, lead(v) OVER o AS following FROM {t}v WINDOW o AS (PARTITION BY qid ORDER BY v DESC, id)),
{t}d AS (SELECT w.*, list_distance(vec, qvec) AS d FROM {t}w w JOIN bs USING (id) JOIN hs USING (qid), {t}c WHERE pos <= most),
{t}t AS (SELECT qid, pos, following, list_sort(list(d) OVER (PARTITION BY qid ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)) AS near FROM {t}d),
{t}u AS (SELECT qid, pos, following, unnest({ks}) AS k, unnest(list_transform({ks}, lambda k: near[k])) AS kth FROM {t}t),
{t}s AS (SELECT k, qid, min(pos) FILTER (kth <= power(2.0, u - following // 19 + 1)) AS stop, max(pos) AS last FROM {t}u JOIN {t}k USING (k), {t}r WHERE pos <= budget GROUP BY k, qid),
{t}a AS (SELECT k, qid, row_number() OVER w AS rank, id, d, coalesce(stop, last) AS fetched, CASE WHEN stop IS NULL THEN 'budget' ELSE 'radius' END AS stop
  FROM {t}d JOIN {t}s USING (qid) WHERE pos <= coalesce(stop, last) WINDOW w AS (PARTITION BY k, qid ORDER BY d, id) QUALIFY row_number() OVER w <= k)"""


def _head(name: str) -> tuple[str, int, int]:
    """(CTEs of the set, its dimensions, its page size in words)."""
    return {"embeddings": (_EMBEDDINGS, D, 1024), "documents": (_DOCUMENTS, BIGRAMS, 4096), "profiles": (_PROFILES, 120, 2048)}[name]


def _walks_by_k(t: str, setting: str, share: float) -> str:
    """CTEs ending in {t}a(setting, k, qid, rank, id, d, fetched): the walk for every k and every row of ``{t}z(setting, c2, x)``, a null x standing for no stop test."""
    order = "PARTITION BY qid ORDER BY pos"
    return f"""
{t}z AS ({setting}), {t}n AS (SELECT count(*) AS n, greatest(1, ceil({share!r} * count(*)))::BIGINT AS cap FROM b),
{t}r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p),
{t}t AS (SELECT qid, id, pos, delta2, dist2, list_sort(list(dist2) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)) AS was, list_sort(list(dist2) OVER ({order} ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)) AS upto
  FROM {t}r, {t}n WHERE pos <= cap + {MOST_K - 1}),
{t}u AS (SELECT qid, id, pos, delta2, dist2, unnest({KS}) AS k, unnest(list_transform({KS}, lambda k: was[k])) AS was, unnest(list_transform({KS}, lambda k: upto[k])) AS best FROM {t}t),
{t}e AS (SELECT setting, k, qid, id, pos, dist2, min(CASE WHEN c2 * delta2 > x * was THEN 2 * pos WHEN (was IS NULL OR dist2 < was) AND c2 * delta2 > x * best THEN 2 * pos + 1 END) OVER (PARTITION BY setting, k, qid) AS event
  FROM {t}u, {t}z, {t}n WHERE pos <= least(n, cap + k - 1)),
{t}a AS (SELECT setting, k, qid, row_number() OVER w AS rank, id, sqrt(dist2) AS d, count(*) OVER (PARTITION BY setting, k, qid) AS fetched FROM {t}e WHERE event IS NULL OR 2 * pos < event
  WINDOW w AS (PARTITION BY setting, k, qid ORDER BY dist2, id) QUALIFY row_number() OVER w <= k)"""


_TRUTH = f"""
truth AS (SELECT qid, id, list_distance(vec, qvec) AS d, row_number() OVER (PARTITION BY qid ORDER BY list_distance(vec, qvec), id) AS rank FROM b, h QUALIFY rank <= {MOST_K})"""


def _measured(by: str) -> str:
    """Points, overall ratio and recall of ``every(by.., k, qid, rank, id, d, fetched)``."""
    return f"""
one AS (SELECT {by}, e.k, e.qid, max(fetched) AS points, avg(CASE WHEN t.d > 0 THEN e.d / t.d WHEN e.d = 0 THEN 1.0 END) AS ratio, count(*) FILTER (o.rank <= e.k) / e.k AS recall
  FROM every e LEFT JOIN truth t ON t.qid = e.qid AND t.rank = e.rank LEFT JOIN truth o ON o.qid = e.qid AND o.id = e.id GROUP BY {by}, e.k, e.qid)
SELECT {by}, k::INT AS k, count(*) AS queries, round(avg(points), 6) AS points, round(avg(ratio), 6) AS overall_ratio, round(avg(recall), 6) AS recall FROM one GROUP BY {by}, k"""


def _ratio_by_k(name: str) -> str:
    head, d, page_words = _head(name)
    settings = f"SELECT * FROM (VALUES ('dual_stop', 16.0, {X_STAR[4.0]!r}), ('capped', 16.0, NULL)) v(setting, c2, x)"
    return f"""WITH {head}, {_sketches(d)}, {_SCALED}, {_walks_by_k('w', settings, SHARE[4.0])}, {_counting('c', d, 4.0, False)}, {_counting('l', d, 9.0, True)}, {_forest('f', d, page_words)}, {_TRUTH},
every AS (SELECT setting AS method, k, qid, rank, id, d, fetched FROM wa UNION ALL SELECT 'collision_counting', k, qid, rank, id, d * r, fetched FROM ca, z UNION ALL SELECT 'relaxed_counting', k, qid, rank, id, d * r, fetched FROM la, z
  UNION ALL SELECT 'zorder_forest', k, qid, rank, id, d * r, fetched FROM fa, z UNION ALL SELECT 'linear_scan', k, qid, rank, id, d, (SELECT count(*) FROM b) FROM truth, (SELECT unnest({KS}) AS k) WHERE rank <= k), {_measured('method')}"""


def _ratio_by_fine_c(name: str) -> str:
    head, d, _ = _head(name)
    settings = "SELECT * FROM (VALUES " + ", ".join(f"({c!r}::DOUBLE, {c * c!r}::DOUBLE, {X_STAR[4.0]!r})" for c in (1.2, 1.4, 1.6, 2.0, 3.0, 4.0)) + ") v(setting, c2, x)"
    return f"""WITH {head}, {_sketches(d)}, {_walks_by_k('w', settings, 0.05)}, {_TRUTH}, every AS (SELECT setting AS c_fine, k, qid, rank, id, d, fetched FROM wa), {_measured('c_fine')}"""


def _hits_by_p(name: str) -> str:
    head, d, _ = _head(name)
    chances = ", ".join(f"({p!r}::DOUBLE, {X_OF[p]!r})" for p in (0.3, 0.5, 0.7, 0.709, 0.9, 0.99, 0.997))
    return f"""WITH {head}, {_sketches(d)}, x AS (SELECT * FROM (VALUES {chances}) v(p, x)),
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p),
t AS (SELECT *, min(dist2) OVER (PARTITION BY qid ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS was, min(dist2) OVER (PARTITION BY qid ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS best, min(dist2) OVER (PARTITION BY qid) AS true2 FROM r),
e AS (SELECT x.p, qid, pos, dist2, true2, min(CASE WHEN delta2 > x * was THEN 2 * pos WHEN (was IS NULL OR dist2 < was) AND delta2 > x * best THEN 2 * pos + 1 END) OVER (PARTITION BY x.p, qid) AS event FROM t, x),
f AS (SELECT p, qid, count(*) AS fetched, sqrt(min(dist2)) <= sqrt(any_value(true2)) * (1 + 1e-12) AS hit FROM e WHERE event IS NULL OR 2 * pos < event GROUP BY p, qid)
SELECT p, round(avg(hit::DOUBLE), 6) AS hit_rate, round(avg(fetched) / (SELECT count(*) FROM b), 6) AS fetched_share FROM f GROUP BY p"""


def _near_documents() -> str:
    """The walk with the documents' cap and the one for the nearest itself, against the true nearest distances."""
    head, n = f"WITH {_DOCUMENTS}, {_sketches(BIGRAMS)}", "(SELECT count(*) FROM b)"
    walks = {"dual_stop": _walk(head, 1, 4.0, X_STAR[4.0], _cap(DOCS_CAP, 1)), "confident_709": _walk(head, 1, 1.0, X_OF[0.709], n)}
    every = " UNION ALL ".join(f"SELECT '{m}' AS method, qid, dist, points_fetched FROM ({w.replace('round(sqrt(dist2), 6) AS dist', 'sqrt(dist2) AS dist')})" for m, w in walks.items())
    return f"""WITH {_DOCUMENTS}, real AS (SELECT qid, min(list_distance(vec, qvec)) AS nearest FROM b, h GROUP BY qid), every AS ({every})
SELECT method, count(CASE WHEN nearest > 0 OR dist = 0 THEN 1 END) AS queries, round(avg(CASE WHEN nearest > 0 THEN dist / nearest WHEN dist = 0 THEN 1.0 END), 6) AS overall_ratio,
  round(avg((dist <= nearest * (1 + 1e-12))::INT), 6) AS hit_rate, round(avg((dist <= 4 * nearest * (1 + 1e-12))::INT), 6) AS within_c, round(avg(points_fetched) / {n}, 6) AS fetched_share
FROM every JOIN real USING (qid) GROUP BY method"""


def _moments() -> str:
    return f"""
WITH c AS (
  SELECT l_partkey AS id, ((year(l_shipdate) * 12 + month(l_shipdate) - 1 - {FIRST_MONTH}) * 3 + list_position(['A', 'N', 'R'], l_returnflag) - 1)::BIGINT AS i, sum(l_quantity) AS x
  FROM lineitem WHERE year(l_shipdate) * 12 + month(l_shipdate) - 1 - {FIRST_MONTH} BETWEEN 0 AND {MONTHS - 1} AND l_returnflag IN ('A', 'N', 'R') GROUP BY ALL
)"""


def oracles() -> dict[str, str]:
    """SQL by query name."""
    out: dict[str, str] = {}
    turn = gaussian_directions(D, M, SEED)
    sketch = ", ".join(f"round(list_inner_product(vec, {_list(turn[j])}), 6) AS s{j}" for j in range(M))
    out["sketch_projection"] = f"WITH {_EMBEDDINGS} SELECT id, {sketch} FROM v"
    ranked = f"{_PAIRS}, r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p)"
    out["sketch_topcap"] = f"{ranked} SELECT qid, id, pos::INT AS place, round(delta2, 6) AS delta2 FROM r WHERE pos <= 10"
    out["toy_example_trace"] = _toy()
    out["dual_stop_k1"] = out["index_roundtrip"] = out["stream_queries"] = out["fold_search"] = _dual(1, 1.2)
    out["dual_stop_k10"] = _dual(10, 1.2)
    out["dual_stop_docs"] = _walk(f"WITH {_DOCUMENTS}, {_sketches(BIGRAMS)}", 1, 4.0, X_STAR[4.0], _cap(DOCS_CAP, 1))
    out["capped_k1"], out["capped_k10"] = _capped(1, 2.0), _capped(10, 2.0)
    n = "(SELECT count(*) FROM b)"
    out["confident_c1_p709"] = out["confident_bins"] = out["confident_window"] = _walk(_PAIRS, 1, 1.0, X_OF[0.709], n)
    out["confident_bins_k5"] = _walk(_PAIRS, 5, 1.0, X_OF[0.709], n)
    out["confident_c12_p90"] = _walk(_PAIRS, 1, 1.2, X_OF[0.9], n)
    out["tuned_cfine_15"], out["tuned_cfine_12"], out["tuned_budget_20"] = _dual(1, 2.0, 1.5), _dual(1, 2.0, 1.2), _dual(1, 2.0, 1.2, 20)
    heads = f"WITH {_EMBEDDINGS}, " + ", ".join(_sketches(D, SEED + i, f"_{i}") for i in range(5))
    cap2 = _cap(SHARE[2.0], 1)
    parts = " UNION ALL ".join(f"SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p_{i}) WHERE pos <= {cap2}" for i in range(5))
    out["boosted_r5"] = f"""{heads}, a AS ({parts})
SELECT qid, 1 AS rank, min_by(id, (dist2, id)) AS id, round(sqrt(min(dist2)), 6) AS dist, (5 * {cap2})::BIGINT AS points_fetched FROM a GROUP BY qid"""
    out["sketch_only_k10"] = f"{ranked} SELECT qid, pos::INT AS rank, id, round(sqrt(dist2), 6) AS dist FROM r WHERE pos <= 10"
    law = lambda x: f"(1 - exp(-({x}) / 2) * (1 + ({x}) / 2 + ({x}) * ({x}) / 8))"
    seen = f"""{ranked}, t AS (SELECT *, min(dist2) OVER (PARTITION BY qid ORDER BY delta2, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS was,
  min(dist2) OVER (PARTITION BY qid ORDER BY delta2, id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS best FROM r)"""
    out["explain_dual_stop"] = f"""{seen} SELECT qid, pos::INT AS pos, id, round(delta2, 6) AS delta2, round({law("1.44 * delta2 / coalesce(was, best)")}, 6) AS confidence,
  CASE WHEN 1.44 * delta2 > {X_STAR[1.2]!r} * was THEN 'stops before its fetch' WHEN (was IS NULL OR dist2 < was) AND 1.44 * delta2 > {X_STAR[1.2]!r} * best THEN 'stops after its fetch' ELSE 'goes on' END AS verdict FROM t WHERE pos <= 10"""
    out["exact_knn_k1"], out["exact_knn_k10"] = _knn(1), _knn(10)
    out["exact_knn_expression_k10"] = out["distance_key_k10"] = _knn(10)
    ten = "SELECT qid, rank::INT AS rank, id, round(d, 6) AS dist, fetched AS points_fetched"
    out["zorder_forest_k10"] = f"WITH {_EMBEDDINGS}, {_SCALED}, {_forest('f', D, 1024, '[10]', 10)} {ten}, stop AS stop_reason FROM fa"
    for name, c, relaxed in (("collision_count_k10", 4.0, False), ("collision_count_relaxed_k10", 9.0, True)):
        out[name] = f"WITH {_EMBEDDINGS}, {_SCALED}, {_counting('c', D, c, relaxed, '[10]')} {ten}, level::INT AS level FROM ca"
    for name in ("embeddings", "documents", "profiles"):
        out[f"overall_ratio_by_k_{name}"], out[f"ratio_by_fine_c_{name}"], out[f"nn_hit_rate_by_p_{name}"] = _ratio_by_k(name), _ratio_by_fine_c(name), _hits_by_p(name)
    a, o = draw(120, D, 1.0, 3)
    keys = lambda vec: f"unnest(list_transform(range(30), lambda t: t || ':' || array_to_string(({_buckets(a, o, 1.0, vec)})[4 * t + 1 : 4 * t + 4], ',')))"
    out["bucket_tables_k10"] = f"""WITH {_EMBEDDINGS}, x AS (SELECT id, {keys('vec')} AS key FROM b), y AS (SELECT qid, {keys('qvec')} AS key FROM h),
f AS (SELECT qid, id, list_distance(vec, qvec) AS d FROM (SELECT DISTINCT qid, id FROM x JOIN y USING (key)) JOIN b USING (id) JOIN h USING (qid)) {_BEST}"""
    # The number of dimensions, 4 ln(n) / eps^2 with eps = .54, follows n: directions for the most that sf0.01 asks for are there, and as many as n asks for are summed.
    eps, most = 0.54, 130
    turned = gaussian_directions(D, most, 5)
    rows = ", ".join(_list(turned[j]) for j in range(most))
    out["jl_range_k10"] = f"""WITH {_EMBEDDINGS}, n AS (SELECT ceil(4 * ln(count(*)) / {eps * eps!r})::BIGINT AS m FROM b), t AS (SELECT unnest(range({most})) AS j, unnest([{rows}]) AS a),
s AS (SELECT id, list(list_inner_product(vec, a) ORDER BY j) AS s FROM b, t, n WHERE j < m GROUP BY id), u AS (SELECT qid, list(list_inner_product(qvec, a) ORDER BY j) AS u FROM h, t, n WHERE j < m GROUP BY qid),
e AS (SELECT qid, id, list_distance(s, u) AS delta FROM s, u), k AS (SELECT qid, id FROM e QUALIFY delta <= min(delta) OVER (PARTITION BY qid) * {1 + eps!r}),
f AS (SELECT qid, id, list_distance(vec, qvec) AS d FROM k JOIN b USING (id) JOIN h USING (qid)) {_BEST}"""
    single = gaussian_directions(D, 9, 13)
    ranks = ", ".join(f"row_number() OVER (PARTITION BY qid ORDER BY abs(list_inner_product(vec, {_list(single[j])}) - list_inner_product(qvec, {_list(single[j])})), id)" for j in range(9))
    out["median_rank_k10"] = f"""WITH {_EMBEDDINGS}, f AS (
  SELECT qid, id, list_distance(vec, qvec) AS d FROM (SELECT qid, id, vec, qvec, list_sort([{ranks}])[5] AS middle FROM b, h) QUALIFY row_number() OVER (PARTITION BY qid ORDER BY middle, id) <= 10)
SELECT qid, rank, id, dist FROM ({_BEST})"""
    out["planner_grid"] = out["planner_table_function"] = _plans()
    walked = _dual(1, 1.2)
    out["stop_profile"] = f"SELECT stop_reason, count(*) AS queries, round(avg(points_fetched), 6) AS mean_pos FROM ({walked}) GROUP BY stop_reason"
    out["overall_ratio_k10"] = f"""
WITH a AS ({_capped(10, 2.0)}), x AS ({_knn(10).replace("round(d, 6) AS dist", "d AS dist")}), y AS ({_capped(10, 2.0).replace("round(sqrt(dist2), 6) AS dist", "sqrt(dist2) AS dist")})
SELECT count(*) AS queries, round(avg(r), 6) AS overall_ratio FROM (SELECT qid, avg(CASE WHEN x.dist > 0 THEN y.dist / x.dist WHEN y.dist = 0 THEN 1.0 END) AS r FROM x JOIN y USING (qid, rank) GROUP BY qid)"""
    out["recall_sets"] = f"""
WITH x AS (SELECT qid, id FROM ({_knn(10)})), y AS (SELECT qid, id FROM ({_capped(10, 2.0)}))
SELECT 'found' AS what, count(*) AS n FROM (SELECT * FROM x INTERSECT SELECT * FROM y) UNION ALL SELECT 'missed', count(*) FROM (SELECT * FROM x EXCEPT SELECT * FROM y)
UNION ALL SELECT 'instead', count(*) FROM (SELECT * FROM y EXCEPT SELECT * FROM x)"""
    out["cap_by_radius"] = f"{ranked} SELECT qid, id FROM r WHERE pos <= 40"
    out["distortion_histogram"] = f"{_PAIRS} SELECT least(31, floor(delta2 / dist2))::INT AS bin, count(*) AS n FROM p WHERE dist2 > 0 GROUP BY 1"
    out["scan_embeddings"] = "SELECT vec_id, label FROM embeddings WHERE label IN (1, 2, 3)"
    out["vector_norms"] = "SELECT vec_id AS id, round(sqrt(list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[])), 6) AS norm FROM embeddings"
    two = "WITH t AS (SELECT vec_id AS id, embedding::DOUBLE[] AS vec, lead(vec_id) OVER w AS next_id, lead(embedding::DOUBLE[]) OVER w AS next_vec FROM embeddings WINDOW w AS (PARTITION BY label ORDER BY vec_id))"
    out["pairwise_l2"] = f"{two} SELECT id, next_id, round(list_distance(vec, next_vec), 6) AS dist FROM t WHERE next_id IS NOT NULL"
    out["cosine_pairs"] = f"{two} SELECT id, next_id, round(list_cosine_similarity(vec, next_vec), 6) AS cosine FROM t WHERE next_id IS NOT NULL"
    out["distinct_vectors"] = f"WITH {_EMBEDDINGS} SELECT id FROM v"
    out["distinct_labels"] = "SELECT label, count(DISTINCT embedding) AS vectors, string_agg(vec_id::VARCHAR, ',' ORDER BY vec_id) AS ids FROM embeddings GROUP BY label"
    out["filtered_knn"] = _knn(5, "(SELECT b.* FROM b WHERE id IN (SELECT vec_id FROM embeddings WHERE label = 3))")
    out["radius_search"] = f"WITH {_EMBEDDINGS} SELECT qid, id, round(list_distance(vec, qvec), 6) AS dist FROM b, h WHERE list_distance(vec, qvec) <= 1.2"
    out["fetch_candidates"] = f"{ranked} SELECT r.id, count(*) AS asked, round(sqrt(any_value(list_inner_product(vec, vec))), 6) AS norm FROM r JOIN b USING (id) WHERE pos <= 5 GROUP BY r.id"
    out["fetch_candidates_smj"] = out["fetch_candidates_shj"] = out["fetch_candidates"]
    grid = f"{_PAIRS}, g AS (SELECT floor(s0 / {GRID})::BIGINT AS g0, floor(s1 / {GRID})::BIGINT AS g1, min(s0) AS lo0, max(s0) AS hi0, min(s1) AS lo1, max(s1) AS hi1, count(*) AS cnt FROM s GROUP BY ALL)"
    out["block_directory"] = f"{grid} SELECT g0, g1, round(lo0, 6) AS lo0, round(hi0, 6) AS hi0, round(lo1, 6) AS lo1, round(hi1, 6) AS hi1, cnt FROM g"
    gap = lambda j: f"power(greatest(lo{j} - q{j}, q{j} - hi{j}, 0.0), 2)"
    out["block_pruning"] = f"{grid} SELECT qid, count(*) AS blocks, sum(cnt)::BIGINT AS points FROM g, q WHERE {gap(0)} + {gap(1)} <= 0.25 GROUP BY qid"
    out["bin_range_join"] = f"{_PAIRS} SELECT qid, id FROM s, q WHERE abs(s0 - q0) <= 0.05"
    out["delete_visible"] = _knn(1, "(SELECT * FROM b WHERE id % 7 <> 0)")
    join_cap = _cap(SHARE[2.0], 3)
    left = "h AS (SELECT id AS qid, vec AS qvec FROM v ORDER BY md5(id::VARCHAR), id LIMIT (SELECT least(100, count(*) // 5) FROM v))"
    labelled = _PAIRS.replace(left, left.replace("h AS", "h0 AS") + ",\nh AS (SELECT vec_id AS qid, embedding::DOUBLE[] AS qvec FROM embeddings WHERE label = 1)").replace("SELECT qid FROM h)", "SELECT qid FROM h0)")
    out["ann_join_k3"] = f"""{labelled},
r AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p),
f AS (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY dist2, id) AS rank FROM r WHERE pos <= {join_cap})
SELECT qid, rank::INT AS rank, id, round(sqrt(dist2), 6) AS dist FROM f WHERE rank <= 3"""
    selves = _PAIRS.replace(left, left.replace("h AS", "h0 AS") + ",\nh AS (SELECT id AS qid, vec AS qvec FROM v WHERE id NOT IN (SELECT qid FROM h0) AND id % 100 = 0)").replace("NOT IN (SELECT qid FROM h))", "NOT IN (SELECT qid FROM h0))")
    out["ann_self_join_k3"] = _walk(selves, 3, 1.2, X_STAR[1.2], _cap(SHARE[1.2], 3))
    by = " UNION ALL ".join([f"SELECT 'capped' AS method, {k} AS k, dist FROM ({_capped(k, 2.0).replace('round(sqrt(dist2), 6) AS dist', 'sqrt(dist2) AS dist')})" for k in (1, 3)] + [f"SELECT 'scan', {k}, dist FROM ({_knn(k).replace('round(d, 6) AS dist', 'd AS dist')})" for k in (1, 3)])
    out["measure_rollup"] = f"SELECT method, k, count(*) AS answers, round(avg(dist), 6) AS mean_dist FROM ({by}) GROUP BY ROLLUP (method, k)"
    out["measure_cube"] = f"SELECT method, k, count(*) AS answers, round(max(dist), 6) AS max_dist FROM ({by}) GROUP BY CUBE (method, k)"
    out["measure_grouping_sets"] = f"SELECT method, k, count(*) AS answers FROM ({by}) GROUP BY GROUPING SETS ((method), (k), ())"
    out["exact_radius_quantile"] = f"{_PAIRS} SELECT qid, round(quantile_cont(delta2, 0.1), 6) AS near FROM p GROUP BY qid"
    w = "(PARTITION BY qid ORDER BY delta2, id)"
    out["rank_by_sketch"] = f"""{_PAIRS} SELECT qid, id, (row_number() OVER {w})::INT AS place, (dense_rank() OVER {w})::INT AS dense, (ntile(4) OVER {w})::INT AS quarter, round(percent_rank() OVER {w}, 6) AS share
FROM p QUALIFY row_number() OVER {w} <= 20"""
    out["running_best"] = f"""{ranked}, f AS (SELECT * FROM r WHERE pos <= 10)
SELECT qid, pos::INT AS pos, id, round(min(dist2) OVER (PARTITION BY qid ORDER BY delta2, id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 6) AS before,
  round(min(dist2) OVER (PARTITION BY qid ORDER BY delta2, id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW), 6) AS best, round(lead(delta2) OVER {w} - delta2, 6) AS gap, first_value(id) OVER {w} AS first_id FROM f"""
    x42 = X_OF[0.42]
    out["stop_trace"] = f"""{seen} SELECT qid, pos::INT AS pos, id, coalesce(1.44 * delta2 > {x42!r} * was, false) AS stops_before, (was IS NULL OR dist2 < was) AND 1.44 * delta2 > {x42!r} * best AS stops_after FROM t WHERE pos <= 10"""
    out["topk_global"] = f"{_PAIRS} SELECT qid, id, round(sqrt(dist2), 6) AS dist FROM p ORDER BY dist2, qid, id LIMIT 25"
    two_heads = f"WITH {_EMBEDDINGS}, {_sketches(D, SEED, '_0')}, {_sketches(D, SEED + 1, '_1')}"
    out["boosted_union"] = two_heads + " " + " UNION ".join(f"SELECT qid, id FROM (SELECT *, row_number() OVER (PARTITION BY qid ORDER BY delta2, id) AS pos FROM p_{i}) WHERE pos <= 5" for i in range(2))
    out["bigram_counts"] = f"WITH {_cells('documents', 'doc_id')} SELECT id, count(*) AS cells, sum(x)::BIGINT AS pairs, max_by(i, (x, i))::BIGINT AS top FROM cells GROUP BY id"
    out["bigram_kernels_agree"] = f"WITH {_cells('documents', 'doc_id')} SELECT id, count(*) AS cells, sum(x)::BIGINT AS pairs FROM cells GROUP BY id"
    types = "(SELECT list(DISTINCT event_type ORDER BY event_type) FROM events)"
    out["user_profiles"] = f"SELECT user_id AS id, ((list_position({types}, event_type) - 1) * 24 + hour(ts))::BIGINT AS i, count(*) AS x FROM events GROUP BY ALL"
    out["order_profiles"] = f"{_moments()} SELECT id, i, round(x, 2) AS x FROM c"
    out["order_profile_norms"] = f"""{_moments()}, n AS (SELECT count(DISTINCT id) AS n FROM c),
m AS (SELECT i, sum(x) / n AS mean, sqrt(greatest(sum(x * x) / n - power(sum(x) / n, 2), 0)) AS spread FROM c, n GROUP BY i, n),
z AS (SELECT i, mean, CASE WHEN spread = 0 THEN 1.0 ELSE spread END AS spread FROM m), t AS (SELECT sum(power(mean / spread, 2)) AS empty FROM z)
SELECT id, round(sqrt(any_value(empty) + sum(power((x - mean) / spread, 2) - power(mean / spread, 2))), 6) AS norm FROM c JOIN z USING (i), t GROUP BY id"""
    pairs = lambda text: f"greatest(coalesce(length(lower({text})), 0) - 1, 0)::BIGINT"
    bare = r"regexp_replace(regexp_replace(html, '(?is)<script\b[^>]*>.*?</script>|<style\b[^>]*>.*?</style>|<!--.*?-->', ' ', 'g'), '<[^>]*>', ' ', 'g')"
    out["page_vectors"] = f"SELECT page_id AS id, {pairs(bare)} AS pairs FROM pages"
    out["conversation_vectors"] = "SELECT conv_id AS id, greatest(length(lower(string_agg(coalesce(text, ''), chr(10) ORDER BY turn))) - 1, 0)::BIGINT AS pairs FROM conversations GROUP BY conv_id"
    # The event types of the tables.
    kinds = ("click", "error", "purchase", "signup", "view")
    out["event_pivot"] = "SELECT user_id, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{k}') AS \"{k}\"" for k in kinds) + " FROM events GROUP BY user_id"
    ends = ", ".join(f"round(min(s{j}), 6) AS lo{j}, round(max(s{j}), 6) AS hi{j}" for j in range(M))
    out["index_directory"] = f"{_PAIRS} SELECT count(*) AS points, {ends}, 0::BIGINT AS outside, (SELECT 10 * count(*) FROM h)::BIGINT AS held FROM s"
    out["hard_set_scan"] = "SELECT vec_id AS id, CASE WHEN list_inner_product(embedding::DOUBLE[], embedding::DOUBLE[]) = 0 THEN 0.0 WHEN embedding IS NULL THEN NULL WHEN vec_id = (SELECT min(vec_id) FROM embeddings) THEN 1.0 ELSE 4.01 END::DOUBLE AS dist FROM embeddings"
    out["distortion_fit"] = f"""{_PAIRS}, x AS (SELECT delta2 / dist2 AS x FROM p WHERE dist2 > 0), c AS (SELECT floor(1000 * {law('x')}) AS bin, count(*) AS n FROM x GROUP BY 1),
g AS (SELECT max(abs(cum / total - (bin + 1) / 1000)) AS gap FROM (SELECT bin, sum(n) OVER (ORDER BY bin) AS cum, sum(n) OVER () AS total FROM c))
SELECT count(*) AS pairs, round(avg(x), 4) AS mean, round(var_samp(x), 4) AS variance, round(any_value(gap), 4) AS max_gap FROM x, g"""
    # Dimensions and page words of the sets.
    out["index_size_published"] = f"""
WITH s AS (SELECT 'embeddings' AS vectors, count(DISTINCT embedding) AS n, max(len(embedding))::INT AS d, 1024 AS page_words FROM embeddings UNION ALL SELECT 'documents', count(DISTINCT text), {BIGRAMS}, 4096 FROM documents
  UNION ALL SELECT 'profiles', count(DISTINCT user_id), (24 * count(DISTINCT event_type))::INT, 2048 FROM events UNION ALL SELECT 'parts', count(DISTINCT l_partkey), {3 * MONTHS}, 2048 FROM lineitem),
t AS (SELECT *, n::DOUBLE AS x, ceil(sqrt(n::DOUBLE * d / page_words)) AS trees FROM s)
SELECT vectors, n, d, page_words, round(x * d / 262144, 2) AS data_mb, round(x * 7 / ln(2) / 262144, 2) AS sketch_mb, round(x * 215 / 262144, 2) AS counting_mb,
  round(x * 20 * trees / 262144, 2) AS forest_low_mb, round((x * (20 + d) * trees - x * d) / 262144, 2) AS forest_high_mb FROM t"""
    out["dims_growth"] = f"""WITH {_LABELS}, w AS (SELECT label, part, n / (SELECT sum(n) FROM g)::DOUBLE * part AS f FROM g, (SELECT unnest([1.0, 0.1, 0.01, 0.001, 0.0001]::DOUBLE[]) AS part)),
s AS (SELECT unnest({TIGHT}) AS share, unnest(range(1, {len(TIGHT) + 1})) AS m)
SELECT label, part, round(f, 12) AS cap_fraction, min(s.m)::INT AS m FROM w LEFT JOIN s ON share <= f * (1 + 1e-12) GROUP BY label, part, f"""
    out["event_props_vectors"] = "SELECT user_id, count(props) AS with_props, sum(coalesce(len(json_keys(props)), 0))::BIGINT AS keys FROM events GROUP BY user_id"
    out["asof_profile"] = """
WITH p AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'purchase'), o AS (SELECT event_id, user_id, ts FROM events WHERE event_type <> 'purchase')
SELECT p.event_id, max_by(o.event_id, (o.ts, o.event_id)) AS latest FROM p LEFT JOIN o ON o.user_id = p.user_id AND (o.ts, o.event_id) < (p.ts, p.event_id) GROUP BY p.event_id"""
    out["stop_confidence"] = f"{ranked} SELECT qid, pos::INT AS pos, round({law('delta2 / dist2')}, 6) AS p FROM r WHERE pos <= 5"
    cell = lambda j: f"greatest(0, least(255, floor(s{j} / 0.5)::BIGINT + 128))"
    bits = " + ".join(f"((({cell(j)} >> {b}) & 1) << {3 * b + j})" for j in range(3) for b in range(8))
    out["zorder_keys"] = f"{_PAIRS} SELECT id, ({bits})::BIGINT AS key FROM s"
    out["hash_buckets"] = f"WITH {_EMBEDDINGS} {_hash_rows('b', 'id', 'vec')}"
    out["collision_counts"] = f"""WITH {_EMBEDDINGS}, x AS ({_hash_rows('b', 'id', 'vec')}), y AS ({_hash_rows('h', 'qid', 'qvec')})
SELECT qid, id, count(*) AS n FROM x JOIN y USING (j, bucket) GROUP BY ALL HAVING count(*) >= 6"""
    out["sparse_dense"] = f"SELECT user_id AS id, (24 * len({types}))::INT AS d, count(*) AS total FROM events GROUP BY user_id"
    out["cap_by_scalar_subquery"] = f"{ranked} SELECT qid, id, pos::INT AS pos FROM r WHERE pos <= (SELECT ceil(0.01 * count(*)) FROM b)"
    out["project_arrow_equals_native"] = f"{_PAIRS} SELECT count(*) AS rows, true AS agree, round(sum(s0 + s1 + s2 + s3 + s4 + s5), 6) AS total FROM s"
    whole = gaussian_directions(BIGRAMS, M, SEED)
    out["sparse_projection"] = f"WITH {_cells('documents', 'doc_id')}, t AS (SELECT unnest(range({BIGRAMS})) AS i, unnest({_list(whole.sum(axis=0))}) AS w) SELECT id, round(sum(x * w), 4) AS total FROM cells JOIN t USING (i) GROUP BY id"
    out["kbest_udaf"] = out["stream_standing_queries"] = _knn(3)
    out["sql_dual_stop"] = f"SELECT qid, rank, id, dist, points_fetched FROM ({walked})"
    out["lateral_nearest"] = f"SELECT qid, id, dist FROM ({_knn(2)})"
    out["near_duplicate_documents"] = _near_documents()
    out["comparison_table"] = _comparison()
    for kind in ("tumbling", "sliding", "session"):
        out[f"stream_{kind}_profiles"] = _profiles(kind)
    keep = "(SELECT * FROM b WHERE id % 10 <> 3)"
    fresh = _walk(_PAIRS.replace("FROM s, q)", "FROM s, q WHERE id % 10 <> 3)"), 1, 1.0, X_OF[0.9], f"(SELECT count(*) FROM {keep} z)")
    out["update_then_search"] = f"SELECT qid, rank, id, dist, points_fetched FROM ({fresh})"
    return out


def _comparison() -> str:
    # As in the measure of this name.
    rows = [
        ("zorder_forest", "1/2 - 1/e", "O((dn/B)^1.5)", "O((dn/B)^0.5 log_B n)", "c = i^2, i >= 2"),
        ("collision_counting", "1/2 - 1/e", "O(n log n / B) or O(n/B)", "O(n log n / B) or O(n/B)", "c = i^2, i >= 2; false positives O(1/n) or O(1)"),
        ("dual_stop", "1/2 - 1/e", "g2 n", "g1 n worst case, g1 << 1", "c > 1"),
        ("capped", "1/2 - 1/e", "g2 n", "g1 n worst case, g1 << 1", "c > 1"),
        ("tuned_dual_stop", "1/2 - 1/e", "g2 n", "g1 n worst case, g1 << 1", "c > 1"),
        ("confident", "p", "g2 n", "O(n/B)", "c >= 1"),
    ]
    # A tree over n sketches of 6 numbers in pages of 1024 words has n * 6 / 1011 pages.
    return f"""WITH p AS (SELECT count(DISTINCT embedding) AS n, max(len(embedding))::INT AS d FROM embeddings), q AS (SELECT n, d, n::DOUBLE * d / 1024 AS data, n * log2(n) / 1024 AS logs, n * 6 / 1011.0::DOUBLE AS tree FROM p)
SELECT method, success, index_size, query_cost, ratio, n, d,
  round(CASE method WHEN 'zorder_forest' THEN power(data, 1.5) WHEN 'collision_counting' THEN logs ELSE tree END, 2) AS index_pages,
  round(CASE method WHEN 'zorder_forest' THEN sqrt(data) * ln(n) / ln(1024) WHEN 'collision_counting' THEN logs WHEN 'confident' THEN data ELSE tree + n * {SHARE[4.0]!r} * ceil(d / 1024) END, 2) AS query_pages
FROM q, (VALUES {_values(rows)}) t(method, success, index_size, query_cost, ratio)"""
