"""DuckDB SQL of the scan engine's queries, written apart from their Spark form."""

from __future__ import annotations

GRID, M_CAL, M_TEST, SEED, MIN_SIZE, PERMILLE = 5, 3, 9, 42, 30, 900
LAM, GAMMA_PERMILLE, CELL = 3, 500, 500
DOC_SHARE = "coalesce((length(\"text\") - length(replace(\"text\", ' ', ''))) * 100000 // nullif(n_chars, 0), 0)"


def rk(value: str, tie: str) -> str:
    return f"((row_number() OVER (ORDER BY {value}, {tie}) - 1) * 10000 // count(*) OVER ())"


def big(expr: str) -> str:
    return f"CAST({expr} AS BIGINT)"


def e6(expr: str) -> str:
    return big(f"floor(({expr}) * 1000000.0 + 0.5)")


def h(col: str, k: int) -> str:
    return f"('0x' || substr({col}, {8 * k + 1}, 8))::BIGINT"


_ORDERS = "orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey"
_LINES = (
    "(SELECT row_number() OVER (ORDER BY l_orderkey, l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) - 1 AS pid, * FROM lineitem)"
)
_PLANTED = f"""
SELECT pid, x, y, CASE WHEN v < CASE region WHEN 0 THEN 333 WHEN 1 THEN 333 WHEN 2 THEN 950 WHEN 3 THEN 750 WHEN 4 THEN 750 ELSE 850 END THEN 'a'
  WHEN v < CASE region WHEN 0 THEN 666 WHEN 1 THEN 666 WHEN 2 THEN 975 WHEN 3 THEN 950 WHEN 4 THEN 800 ELSE 950 END THEN 'b' ELSE 'c' END AS type, region
FROM (SELECT pid, x, y, v, CASE WHEN (x-2000)*(x-2000)+(y-8000)*(y-8000) <= 2250000 THEN 0 WHEN (x-8000)*(x-8000)+(y-2000)*(y-2000) <= 2250000 THEN 1
    WHEN (x-2000)*(x-2000)+(y-2000)*(y-2000) <= 2250000 THEN 2 WHEN (x-8000)*(x-8000)+(y-8000)*(y-8000) <= 2250000 THEN 3
    WHEN (x-5000)*(x-5000)+(y-5000)*(y-5000) <= 2250000 THEN 4 ELSE 5 END AS region
  FROM (SELECT o_orderkey AS pid, {h('m', 0)} * 10000 // 4294967296 AS x, {h('m', 1)} * 10000 // 4294967296 AS y, {h('m', 2)} * 1000 // 4294967296 AS v
    FROM (SELECT o_orderkey, md5(concat_ws('|', 1, o_orderkey)) AS m FROM orders)))"""

POINTS = {
    "documents": f"SELECT doc_id AS pid, {rk('n_chars', 'doc_id')} AS x, {rk(DOC_SHARE, 'doc_id')} AS y, lang AS type FROM documents",
    "customer": f"SELECT c_custkey AS pid, {rk('c_acctbal', 'c_custkey')} AS x, {big('c_nationkey * 400 + 200')} AS y, c_mktsegment AS type FROM customer",
    "part": f"SELECT p_partkey AS pid, {rk('p_retailprice', 'p_partkey')} AS x, {big('p_size * 199')} AS y, p_type AS type FROM part",
    "orders_nation": f"SELECT o_orderkey AS pid, {rk('o_totalprice', 'o_orderkey')} AS x, {rk('o_orderdate', 'o_orderkey')} AS y, n_name AS type FROM {_ORDERS}",
    "events": f"SELECT event_id AS pid, {rk('ts', 'event_id')} AS x, {rk('value', 'event_id')} AS y, event_type AS type FROM events",
    "lineitem": f"SELECT pid, {rk('l_extendedprice', 'pid')} AS x, {rk('l_shipdate', 'pid')} AS y, l_returnflag AS type FROM {_LINES}",
    "planted": f"SELECT pid, x, y, type FROM ({_PLANTED})",
}
CENTERS = f"SELECT CAST(i * {GRID} + j AS INTEGER) AS cid, i * {10000 // GRID} AS cx, j * {10000 // GRID} AS cy FROM range({GRID}) a(i), range({GRID}) b(j)"
EUCLID = "(x - cx) * (x - cx) + (y - cy) * (y - cy)"


def base(name: str = "documents", metric: str = EUCLID, cap: bool = True) -> str:
    """CTEs p, c, d, s (all) and q (up to half the points)."""
    limit = "WHERE pos <= (SELECT count(*) // 2 FROM p)" if cap else ""
    return f"""WITH p AS ({POINTS[name]}), c AS ({CENTERS}),
d AS (SELECT cid, pid, type, {metric} AS d2 FROM p, c),
s AS (SELECT *, row_number() OVER (PARTITION BY cid ORDER BY d2, pid) AS pos, lead(d2) OVER (PARTITION BY cid ORDER BY d2, pid) AS after FROM d),
q AS (SELECT * FROM s {limit})"""


LABELS = f"""o AS (SELECT type, row_number() OVER (ORDER BY pid) AS r FROM p),
lab AS (SELECT trial, pid, o.type FROM (SELECT CAST(t.range AS INTEGER) AS trial, pid,
    row_number() OVER (PARTITION BY t.range ORDER BY md5(concat_ws('|', {SEED}, t.range, pid)), pid) AS r FROM p, range(1, {M_CAL + M_TEST + 1}) t) JOIN o USING (r)
  UNION ALL SELECT 0, pid, type FROM p)"""


def scores(measure: str = "simpson", low: int = MIN_SIZE, source: str = "q") -> str:
    """CTE f: trial, cid, size, f over observed (0) and shuffled labels."""
    if measure == "simpson":
        step, value = "2 * nj", "1.0 - CAST(theta AS DOUBLE) / CAST(pos * (pos - 1) AS DOUBLE)"
    else:
        step, value = "CASE WHEN nj > 0 THEN nj * ln(nj / (nj + 1)) ELSE 0.0 END - ln(nj + 1)", "theta / pos + ln(pos)"
    return f"""a AS (SELECT trial, cid, pos, row_number() OVER (PARTITION BY trial, cid, lab.type ORDER BY pos) - 1 AS nj FROM {source} JOIN lab USING (pid)),
th AS (SELECT trial, cid, pos, sum({step}) OVER (PARTITION BY trial, cid ORDER BY pos ROWS UNBOUNDED PRECEDING) AS theta FROM a),
f AS (SELECT trial, cid, pos AS size, {value} AS f FROM th WHERE pos >= {low})"""


def levels(permille: int) -> str:
    return f"""ref AS (SELECT size, n_scores, f AS r FROM (SELECT size, f, row_number() OVER (PARTITION BY size ORDER BY f) AS k, count(*) OVER (PARTITION BY size) AS n_scores
  FROM f WHERE trial BETWEEN 1 AND {M_CAL}) WHERE k = greatest(({permille} * n_scores + 999) // 1000, 1))"""


def index(direction: str = "high", measure: str = "simpson") -> str:
    """CTEs up to idx: trial, cid, size, v (index in millionths)."""
    permille = PERMILLE if direction == "high" else 1000 - PERMILLE
    return f"{base()}, {LABELS}, {scores(measure)}, {levels(permille)}, idx AS (SELECT trial, cid, size, {e6('f / r')} AS v FROM f JOIN ref USING (size) WHERE r > 0)"


def best(source: str, direction: str = "high", where: str = "true") -> str:
    """Best row per trial of cid, size, v."""
    way = "DESC" if direction == "high" else "ASC"
    return f"SELECT trial, cid, size, v FROM (SELECT *, row_number() OVER (PARTITION BY trial ORDER BY v {way}, size DESC, cid) AS place FROM {source} WHERE {where}) WHERE place = 1"


def p_value(direction: str) -> str:
    test = ">=" if direction == "high" else "<="
    return f"""{index(direction)}, top AS ({best('idx', direction)}),
t AS (SELECT count(*) FILTER (WHERE v {test} (SELECT v FROM top WHERE trial = 0)) AS b, count(*) AS m FROM top WHERE trial > {M_CAL})
SELECT b, m, {e6('CAST(1 + b AS DOUBLE) / (1 + m)')} AS p_value_e6, {e6('CAST(b AS DOUBLE) / m')} AS p_raw_e6 FROM t"""


LANGS = ("de", "en", "es", "fr")
WIDE = f"""{base()}, n AS (SELECT cid, pos, {', '.join(f"{big(f"sum(CASE WHEN type = '{t}' THEN 1 ELSE 0 END) OVER (PARTITION BY cid ORDER BY pos ROWS UNBOUNDED PRECEDING)")} AS n_{t}" for t in LANGS)} FROM q)"""
#: Type counts of every prefix in long form, absent types left out; for measures from all counts.
LONG = f"""{base()}, ty AS (SELECT type, count(*) AS total FROM p GROUP BY type),
n AS (SELECT q.cid, q.pos, ty.type, ty.total, {big('sum(CASE WHEN q.type = ty.type THEN 1 ELSE 0 END) OVER (PARTITION BY q.cid, ty.type ORDER BY q.pos ROWS UNBOUNDED PRECEDING)')} AS c FROM q, ty)"""
XLOGX = "CASE WHEN {0} > 0 THEN {0} * ln({0}) ELSE 0.0 END".format


def example() -> str:
    gain = "sum(CASE WHEN {0} > 0 THEN {0} * ln(CAST({0} AS DOUBLE) * every / (CAST({1} AS DOUBLE) * t)) ELSE 0.0 END)".format
    return f"""WITH h AS (SELECT o_orderpriority AS cand, o_orderstatus AS type, count(*) AS n FROM orders GROUP BY ALL), ty AS (SELECT type, {big('sum(n)')} AS t FROM h GROUP BY type),
w AS (SELECT k.cand, coalesce(h.n, 0) AS c, ty.t FROM (SELECT DISTINCT cand FROM h) k CROSS JOIN ty LEFT JOIN h ON h.cand = k.cand AND h.type = ty.type),
v AS (SELECT *, {big('sum(c) OVER (PARTITION BY cand)')} AS own, {big('sum(t) OVER (PARTITION BY cand)')} AS every FROM w)
SELECT cand, {e6(f"{gain('c', 'own')} + {gain('(t - c)', '(every - own)')}")} AS mnss_e6, {e6('1.0 - CAST(sum(c * (c - 1)) AS DOUBLE) / (sum(c) * (sum(c) - 1))')} AS si_e6, {e6(f"ln(sum(c)) - sum({XLOGX('c')}) / sum(c)")} AS se_e6 FROM v GROUP BY cand"""


MNSS = f"""SELECT cid, pos AS size, sum({XLOGX('c')}) - {XLOGX('pos')} + sum({XLOGX('(total - c)')}) - {XLOGX('sum(total - c)')} - sum({XLOGX('total')}) + {XLOGX('sum(total)')} AS llr FROM n GROUP BY cid, pos"""


def raw_best(measure: str) -> str:
    return f"{base()}, {LABELS}, {scores(measure)}, v AS (SELECT trial, cid, size, {e6('f')} AS v FROM f WHERE trial = 0) SELECT cid, size, v AS score_e6 FROM ({best('v')})"


def reduced() -> str:
    """CTEs st1, st2, st3 (scored rows of each stage) and act1, act2 (survivors)."""
    ctes = [index(), "cap AS (SELECT count(*) // 2 AS n FROM p)", f"w AS (SELECT n, (n + {LAM - 1}) // {LAM} AS step FROM cap)", "obs AS (SELECT cid, size, v FROM idx WHERE trial = 0)", "act0 AS (SELECT cid FROM c)"]
    for k in range(1, LAM + 1):
        ctes.append(f"st{k} AS (SELECT obs.* FROM obs JOIN act{k - 1} USING (cid), w WHERE size > step * {k - 1} AND size <= step * {k})")
        if k < LAM:
            seen = " UNION ALL ".join(f"SELECT * FROM st{i}" for i in range(1, k + 1))
            ctes.append(f"b{k} AS (SELECT * FROM (SELECT *, row_number() OVER (PARTITION BY cid ORDER BY v DESC, size DESC) AS place FROM ({seen})) WHERE place = 1)")
            ctes.append(f"r{k} AS (SELECT cid, b.v, row_number() OVER (ORDER BY (b.v IS NOT NULL), b.v DESC, b.size DESC, cid) AS place, count(*) OVER () AS n FROM act{k - 1} LEFT JOIN (SELECT cid, v, size FROM b{k}) b USING (cid))")
            ctes.append(f"act{k} AS (SELECT cid, v FROM r{k} WHERE place <= ({GAMMA_PERMILLE} * n + 999) // 1000 OR v IS NULL)")
    return ", ".join(ctes)


def rounds(n: int) -> str:
    one = f"{index()}, t1 AS ({best('idx', where='trial = 0')})"
    if n == 1:
        return f"{one} SELECT 1 AS round, cid, size, v AS index_e6 FROM t1"
    return f"""{one}, gone AS (SELECT pid FROM q JOIN t1 ON q.cid = t1.cid AND q.pos <= t1.size),
d2 AS (SELECT cid, pid, type, d2 FROM d WHERE pid NOT IN (SELECT pid FROM gone)),
s2 AS (SELECT *, row_number() OVER (PARTITION BY cid ORDER BY d2, pid) AS pos FROM d2), q2 AS (SELECT * FROM s2 WHERE pos <= (SELECT count(*) // 2 FROM p)),
a2 AS (SELECT cid, pos, row_number() OVER (PARTITION BY cid, type ORDER BY pos) - 1 AS nj FROM q2),
th2 AS (SELECT cid, pos, sum(2 * nj) OVER (PARTITION BY cid ORDER BY pos ROWS UNBOUNDED PRECEDING) AS theta FROM a2),
i2 AS (SELECT 0 AS trial, cid, size, {e6('(1.0 - CAST(theta AS DOUBLE) / CAST(pos * (pos - 1) AS DOUBLE)) / r')} AS v FROM th2 JOIN ref ON pos = size WHERE r > 0 AND pos >= {MIN_SIZE})
SELECT 2 AS round, cid, size, v AS index_e6 FROM ({best('i2')})"""


def members(direction: str) -> str:
    return f"{index(direction)}, t AS ({best('idx', direction, 'trial = 0')}) SELECT pid FROM q JOIN t ON q.cid = t.cid AND q.pos <= t.size"


SEGMENTS = "(SELECT r_name AS region, n_name AS nation, c_mktsegment AS segment FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
SIMPSON_FOLD = f"CASE WHEN sum(c) > 1 THEN 1.0 - CAST(sum(c * (c - 1)) AS DOUBLE) / CAST(sum(c) * (sum(c) - 1) AS DOUBLE) ELSE 1.0 END"


def folded(start: str, source: str = "events") -> str:
    return f"SELECT w AS window_start, {big('sum(c)')} AS n, {e6(SIMPSON_FOLD)} AS simpson_e6 FROM (SELECT {start} AS w, event_type, count(*) AS c FROM {source} GROUP BY ALL) GROUP BY w"


_CELL_TYPES = ("A", "N", "R")
CELLS_BEST = f"""WITH p AS ({POINTS['lineitem']}), c AS ({CENTERS}),
w AS (SELECT x // {CELL} AS gx, y // {CELL} AS gy, {', '.join(f"count(*) FILTER (WHERE type = '{t}') AS c_{t}" for t in _CELL_TYPES)} FROM p GROUP BY ALL),
d AS (SELECT cid, gx, gy, {', '.join(f'c_{t}' for t in _CELL_TYPES)}, (gx * {CELL} + {CELL // 2} - cx) * (gx * {CELL} + {CELL // 2} - cx) + (gy * {CELL} + {CELL // 2} - cy) * (gy * {CELL} + {CELL // 2} - cy) AS d2 FROM w, c),
r AS (SELECT cid, {', '.join(f'sum(c_{t}) OVER (PARTITION BY cid ORDER BY d2, gx, gy ROWS UNBOUNDED PRECEDING) AS n_{t}' for t in _CELL_TYPES)} FROM d),
z AS (SELECT cid, {big('n_A + n_N + n_R')} AS size, CAST(n_A * (n_A - 1) + n_N * (n_N - 1) + n_R * (n_R - 1) AS DOUBLE) AS theta FROM r),
v AS (SELECT cid, size, {e6('1.0 - theta / CAST(size * (size - 1) AS DOUBLE)')} AS v FROM z WHERE size >= {MIN_SIZE} AND size <= (SELECT count(*) // 2 FROM p))
SELECT cid, size, v AS f_e6 FROM v ORDER BY v DESC, size DESC, cid LIMIT 1"""

SQL: dict[str, str] = {
    **{f"points_{k}": f"SELECT pid, x, y, type FROM ({v})" for k, v in POINTS.items() if k != "lineitem"},
    "type_domain": f"SELECT type, CAST(dense_rank() OVER (ORDER BY type) - 1 AS INTEGER) AS type_id, count(*) AS n_total FROM ({POINTS['orders_nation']}) GROUP BY type",
    "centers_grid": f"""WITH p AS (SELECT o_custkey AS x, CAST(floor(epoch(o_orderdate) / 86400) AS BIGINT) AS y FROM orders), e AS (SELECT min(x) AS lx, max(x) AS hx, min(y) AS ly, max(y) AS hy FROM p)
SELECT CAST(i * {GRID} + j AS INTEGER) AS cid, {big(f'lx + i * ((hx - lx + 1) // {GRID})')} AS cx, {big(f'ly + j * ((hy - ly + 1) // {GRID})')} AS cy FROM range({GRID}) a(i), range({GRID}) b(j), e WHERE lx IS NOT NULL""",
    "sampled_centers": f"SELECT CAST(row_number() OVER (ORDER BY m, pid) - 1 AS INTEGER) AS cid, x AS cx, y AS cy FROM (SELECT *, md5(concat_ws('|', {SEED}, pid)) AS m FROM ({POINTS['documents']}) ORDER BY m, pid LIMIT 25)",
    "seq_documents": f"{base()} SELECT cid, pos, pid, d2 FROM q",
    "seq_chebyshev": f"{base('part', 'greatest(abs(x - cx), abs(y - cy))')} SELECT cid, pos, pid, d2 AS d FROM q",
    "seq_closed_ties": f"{base('part')} SELECT cid, pos AS size, d2 FROM q WHERE after IS NULL OR after > d2",
    "range_enumeration_small": f"""WITH p AS (SELECT s_suppkey AS pid, {rk('s_acctbal', 's_suppkey')} AS x, s_nationkey * 400 + 200 AS y, r_name AS type FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey),
c AS ({CENTERS}), d AS (SELECT cid, type, {EUCLID} AS d2 FROM p, c), r AS (SELECT DISTINCT cid, d2 AS rim FROM d),
t AS (SELECT r.cid, rim, type, count(*) AS n FROM r JOIN d ON r.cid = d.cid AND d2 <= rim GROUP BY ALL)
SELECT cid, {big('sum(n) OVER (PARTITION BY cid, rim)')} AS size, type, n FROM t""",
    "prefix_counts_wide": f"{WIDE} SELECT * FROM n",
    "prefix_counts_long": f"{WIDE} " + " UNION ALL ".join(f"SELECT cid, pos, 'n_{t}' AS type, n_{t} AS n FROM n" for t in LANGS),
    "table1_scores": example(),
    "simpson_full": f"{LONG} SELECT cid, pos AS size, {e6('1.0 - CAST(sum(c * (c - 1)) AS DOUBLE) / CAST(pos * (pos - 1) AS DOUBLE)')} AS f_e6 FROM n WHERE pos >= 2 GROUP BY cid, pos",
    "entropy_full": f"{LONG} SELECT cid, pos AS size, {e6(f"ln(pos) - sum({XLOGX('c')}) / pos")} AS f_e6 FROM n WHERE pos >= 2 GROUP BY cid, pos",
    "entropy_incremental": f"{LONG} SELECT cid, pos AS size, {e6(f"ln(pos) - sum({XLOGX('c')}) / pos")} AS f_e6 FROM n WHERE pos >= 2 GROUP BY cid, pos",
    "richness_prefix": f"{LONG} SELECT cid, pos AS size, count(*) FILTER (WHERE c > 0) AS n_types FROM n WHERE pos >= 2 GROUP BY cid, pos",
    "mnss_full": f"{LONG} SELECT cid, size, {e6('llr')} AS llr_e6 FROM ({MNSS})",
    "simpson_incremental": f"{LONG} SELECT cid, pos AS size, {big('sum(c * (c - 1))')} AS theta FROM n WHERE pos >= 2 GROUP BY cid, pos",
    "simpson_blocked": f"{LONG} SELECT cid, pos AS size, {big('sum(c * (c - 1))')} AS theta FROM n WHERE pos >= 2 GROUP BY cid, pos",
    "full_vs_incremental_diff": f"""{LONG}, f AS (SELECT cid, pos, {e6('1.0 - CAST(sum(c * (c - 1)) AS DOUBLE) / CAST(pos * (pos - 1) AS DOUBLE)')} AS a, {e6('1.0 - CAST(sum(c * c) - pos AS DOUBLE) / CAST(pos * (pos - 1) AS DOUBLE)')} AS b FROM n WHERE pos >= 2 GROUP BY cid, pos)
SELECT count(*) AS n_rows, count(*) FILTER (WHERE a <> b) AS n_diff, {big('sum(a)')} AS sum_full, {big('sum(b)')} AS sum_incremental FROM f""",
    "label_shuffle": f"{base()}, {LABELS} SELECT trial, pid, type FROM lab WHERE trial BETWEEN 1 AND {M_CAL}",
    "label_shuffle_totals": f"SELECT CAST(t.range AS INTEGER) AS trial, type, count(*) AS n FROM ({POINTS['documents']}), range(1, {M_CAL + 1}) t GROUP BY ALL",
    **{f"reference_{d}_{m}": f"{base()}, {LABELS}, {scores(m)}, {levels(PERMILLE if d == 'high' else 1000 - PERMILLE)} SELECT size, n_scores, {e6('r')} AS r_e6 FROM ref" for d in ("high", "low") for m in ("simpson", "entropy")},
    "reference_whole_percent": f"{base()}, {LABELS}, {scores()}, {levels(910)} SELECT size, n_scores, {e6('r')} AS r_e6 FROM ref",
    **{f"index_{d}": f"{index(d)} SELECT cid, size, v AS index_e6 FROM idx WHERE trial = 0" for d in ("high", "low")},
    **{f"best_candidate_{d}": f"{index(d)} SELECT cid, size, v AS index_e6 FROM ({best('idx', d, 'trial = 0')})" for d in ("high", "low")},
    "mnss_best": f"{LONG}, v AS (SELECT 0 AS trial, cid, size, {e6('llr')} AS v FROM ({MNSS}) WHERE size >= {MIN_SIZE}) SELECT cid, size, v AS score_e6 FROM ({best('v')})",
    "raw_simpson_best": raw_best("simpson"),
    "raw_entropy_best": raw_best("entropy"),
    "null_maxima": f"{index()} SELECT trial, v AS index_e6 FROM ({best('idx', where=f'trial > {M_CAL}')})",
    "p_value_high": p_value("high"),
    "p_value_low": p_value("low"),
    "heuristic_stage1_survivors": f"{reduced()} SELECT cid, v AS best_e6 FROM act1",
    "heuristic_best": f"{reduced()}, st AS (SELECT 0 AS trial, * FROM ({' UNION ALL '.join(f'SELECT * FROM st{k}' for k in range(1, LAM + 1))})) SELECT cid, size, v AS index_e6 FROM ({best('st')})",
    "space_share": f"""WITH RECURSIVE n AS (SELECT CAST(c_nationkey AS BIGINT) AS nation, count(*) // 2 AS cap FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY ALL HAVING count(*) // 2 > 0),
g(lam, gamma) AS (VALUES (10, 50), (10, 75), (20, 50), (20, 75)), k AS (SELECT lam, gamma, 1 AS stage, {GRID * GRID} AS left_ FROM g UNION ALL SELECT lam, gamma, stage + 1, (left_ * gamma + 99) // 100 FROM k WHERE stage < lam)
SELECT nation, cap, CAST(lam AS INTEGER) AS lam, CAST(gamma AS INTEGER) AS gamma_percent, {e6(f"CAST(sum(left_ * greatest(least(stage * ((cap + lam - 1) // lam), cap) - (stage - 1) * ((cap + lam - 1) // lam), 0)) AS DOUBLE) / (cap * {GRID * GRID})")} AS share_e6
FROM n, k GROUP BY nation, cap, lam, gamma""",
    "detect_round1": rounds(1),
    "detect_round2": rounds(2),
    "pattern_members": members("low"),
    "pattern_overlap": f"SELECT count(*) FILTER (WHERE a.pid IS NOT NULL AND b.pid IS NOT NULL) AS n_both, count(*) FILTER (WHERE b.pid IS NULL) AS n_only_a, count(*) FILTER (WHERE a.pid IS NULL) AS n_only_b FROM ({members('high')}) a FULL JOIN ({members('low')}) b ON a.pid = b.pid",
    "f1_of_a_disk": f"""WITH p AS ({_PLANTED}), t AS (SELECT (x-2000)*(x-2000)+(y-8000)*(y-8000) <= 2250000 AS d, region < 2 AS t FROM p),
n AS (SELECT count(*) FILTER (WHERE d AND t) AS tp, count(*) FILTER (WHERE d AND NOT t) AS fp, count(*) FILTER (WHERE t AND NOT d) AS fn FROM t)
SELECT tp, fp, fn, {e6('2.0 * tp / (2 * tp + fp + fn)')} AS f1_e6 FROM n""",
    "squeeze_spread": f"""{base('part', cap=False)}, ty AS (SELECT DISTINCT type FROM p),
n AS (SELECT q.cid, q.pos, ty.type, sum(CASE WHEN q.type = ty.type THEN 1 ELSE 0 END) OVER (PARTITION BY q.cid, ty.type ORDER BY q.pos ROWS UNBOUNDED PRECEDING) AS c FROM q, ty)
SELECT pos AS size, type, {e6('min(CAST(c AS DOUBLE) / pos)')} AS min_e6, {e6('max(CAST(c AS DOUBLE) / pos)')} AS max_e6, count(*) AS n FROM n GROUP BY pos, type""",
    "composition_pivot": f"SELECT region, {', '.join(f"count(*) FILTER (WHERE segment = '{s}') AS {s}" for s in ('AUTOMOBILE', 'BUILDING', 'FURNITURE', 'HOUSEHOLD', 'MACHINERY'))} FROM {SEGMENTS} GROUP BY region",
    "composition_rollup": f"SELECT region, nation, segment, count(*) AS n, {big('grouping(region) * 4 + grouping(nation) * 2 + grouping(segment)')} AS gid FROM {SEGMENTS} GROUP BY ROLLUP (region, nation, segment)",
    "composition_cube": f"SELECT region, segment, count(*) AS n, {big('grouping(region) * 2 + grouping(segment)')} AS gid FROM {SEGMENTS} GROUP BY CUBE (region, segment)",
    "composition_grouping_sets": f"SELECT region, segment, count(*) AS n, {big('grouping(region) * 2 + grouping(segment)')} AS gid FROM {SEGMENTS} GROUP BY GROUPING SETS ((region, segment), (segment), ())",
    "cells_counts": f"SELECT x // {CELL} AS cell_x, y // {CELL} AS cell_y, type, count(*) AS n FROM ({POINTS['lineitem']}) GROUP BY ALL",
    "cells_best": CELLS_BEST,
    "sql_surface": f"SELECT user_id, {big('sum(c)')} AS n, {e6(SIMPSON_FOLD)} AS simpson_e6 FROM (SELECT user_id, event_type, count(*) AS c FROM events GROUP BY ALL) GROUP BY user_id",
    "ring_candidates": f"""{WIDE}, k AS (SELECT a.cid, a.pos AS inn, b.pos AS out_, {', '.join(f'b.n_{t} - a.n_{t} AS m_{t}' for t in LANGS)} FROM n a JOIN n b ON a.cid = b.cid AND b.pos > a.pos WHERE a.pos IN (50, 100))
SELECT cid, inn AS "inner", out_ AS "outer", {e6(f"1.0 - CAST({' + '.join(f'm_{t} * (m_{t} - 1)' for t in LANGS)} AS DOUBLE) / CAST((out_ - inn) * (out_ - inn - 1) AS DOUBLE)")} AS f_e6 FROM k WHERE out_ - inn >= {MIN_SIZE}""",
    "asof_label": """WITH e AS (SELECT event_id, user_id AS k, CAST(floor(epoch(ts)) AS BIGINT) AS t FROM events),
o AS (SELECT o_custkey AS k, CAST(floor(epoch(o_orderdate)) AS BIGINT) % 2592000 + 1704067200 AS t, o_orderstatus AS type, o_orderkey FROM orders),
j AS (SELECT event_id, type, row_number() OVER (PARTITION BY event_id ORDER BY o.t DESC, o_orderkey DESC) AS place FROM e LEFT JOIN o ON e.k = o.k AND o.t <= e.t)
SELECT event_id, type FROM j WHERE place = 1""",
    "interval_pairs": """WITH e AS (SELECT event_id, user_id, event_type, CAST(floor(epoch(ts)) AS BIGINT) AS t FROM events)
SELECT a.event_type AS "first", b.event_type AS "second", count(*) AS n_pairs FROM e a JOIN e b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.t - a.t BETWEEN 0 AND 3600 GROUP BY ALL""",
    "mixture_by_hour": folded("date_trunc('hour', ts)"),
    "mixture_sliding": folded("time_bucket(INTERVAL 30 minutes, ts) - k * INTERVAL 30 minutes", "(SELECT ts, event_type, k FROM events, range(4) r(k))"),
    "mixture_session": f"""WITH g AS (SELECT user_id, ts, event_type, CASE WHEN ts >= lag(ts) OVER w + INTERVAL 30 minutes OR lag(ts) OVER w IS NULL THEN 1 ELSE 0 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
s AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, new DESC ROWS UNBOUNDED PRECEDING) AS sid FROM g),
t AS (SELECT user_id, sid, event_type, min(ts) AS t0, count(*) AS c FROM s GROUP BY ALL)
SELECT min(t0) AS window_start, user_id, {big('sum(c)')} AS n, {e6(SIMPSON_FOLD)} AS simpson_e6 FROM t GROUP BY user_id, sid""",
    "stream_equals_batch": "SELECT date_trunc('hour', ts) AS window_start, event_type AS type, count(*) AS n FROM events GROUP BY ALL",
    "embedding_ball_mixture": f"""WITH e AS (SELECT vec_id AS pid, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings), o AS (SELECT CAST(pid AS INTEGER) AS cid, v AS w FROM e WHERE pid < {GRID}),
d AS (SELECT cid, pid, label, round(list_sum(list_transform(list_zip(v, w), lambda z: (z[1] - z[2]) * (z[1] - z[2]))), 6) AS d2 FROM e, o),
s AS (SELECT *, row_number() OVER (PARTITION BY cid ORDER BY d2, pid) AS pos FROM d), q AS (SELECT * FROM s WHERE pos <= (SELECT count(*) // 2 FROM e)),
a AS (SELECT cid, pos, CASE WHEN row_number() OVER (PARTITION BY cid, label ORDER BY pos) = 1 THEN 1 ELSE 0 END AS new FROM q)
SELECT cid, pos AS size, {big('sum(new) OVER (PARTITION BY cid ORDER BY pos ROWS UNBOUNDED PRECEDING)')} AS n_types FROM a""",
    "json_type_mixture": f"SELECT k, {big('sum(c)')} AS n, {e6(SIMPSON_FOLD)} AS simpson_e6 FROM (SELECT json_extract_string(props, '$.k') AS k, event_type, count(*) AS c FROM events GROUP BY ALL) GROUP BY k",
    "url_host_mixture": "SELECT regexp_extract(url, '^([a-z]+)://', 1) AS scheme, count(*) AS n FROM pages GROUP BY ALL",
    "conversation_role_mixture": "SELECT role, turn, count(*) AS n FROM conversations GROUP BY ALL",
    "label_pair_mixture": f"SELECT lang, {big('sum(c)')} AS n, {e6(SIMPSON_FOLD)} AS simpson_e6 FROM (SELECT lang, quality, toxic, count(*) AS c FROM documents JOIN labels USING (doc_id) GROUP BY ALL) GROUP BY lang",
    "supplier_region_mixture": "SELECT r_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY r_name",
    "benchmark_length_buckets": "SELECT bucket, count(*) AS n, min(len) AS min_len, max(len) AS max_len FROM (SELECT length(\"text\") AS len, ntile(4) OVER (ORDER BY length(\"text\"), item_id) AS bucket FROM benchmark) GROUP BY bucket",
}
