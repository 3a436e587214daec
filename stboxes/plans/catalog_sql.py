"""DuckDB SQL of the registered queries. Archives are common table expressions; every query derives its answer anew."""

from __future__ import annotations

_WALK = """
ev AS (SELECT event_id, ts, user_id, CAST((epoch_us(ts) - epoch_us(TIMESTAMP '2024-01-01')) // 21600000000 AS INTEGER) AS t,
              CAST(round(value * 100) AS BIGINT) - 5000 AS dx, 2 * CAST(json_extract_string(props, '$.k') AS BIGINT) - 99 AS dy FROM events),
raw AS (SELECT user_id AS object_id, t, ts AS tm, event_id AS seq,
               CAST(sum(dx) OVER w AS BIGINT) AS x, CAST(sum(dy) OVER w AS BIGINT) AS y
        FROM ev WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING)),
ends AS (SELECT min(x) a, max(x) b, min(y) c, max(y) d FROM raw),
samples AS (SELECT object_id, t, tm, seq, CASE WHEN a = b THEN 0 ELSE (x - a) * 10000 // (b - a) END AS x, CASE WHEN c = d THEN 0 ELSE (y - c) * 10000 // (d - c) END AS y FROM raw, ends)
"""
_CUSTOMERS = """
li AS (SELECT l_orderkey, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem GROUP BY 1),
samples AS (SELECT o_custkey AS object_id, CAST((epoch_us(o_orderdate) - epoch_us(TIMESTAMP '1995-01-01')) // 2592000000000 AS INTEGER) AS t, o_orderdate AS tm, o_orderkey AS seq,
                   CAST(round(o_totalprice * 100) AS BIGINT) // 10000 AS x, coalesce(q, 0) AS y FROM orders LEFT JOIN li ON o_orderkey = l_orderkey)
"""
_CONVERSATIONS = """
samples AS (SELECT conv_id AS object_id, CAST(turn AS INTEGER) AS t, 0 AS tm, turn AS seq, CAST(coalesce(length(text), 0) AS BIGINT) AS x,
                   CAST(coalesce(len(string_split(text, ' ')), 0) AS BIGINT) AS y FROM conversations)
"""
_STEP = """
inst AS (SELECT object_id, t, min(x) x_lo, max(x) x_hi, min(y) y_lo, max(y) y_hi, arg_max(x, (tm, seq)) lx, arg_max(y, (tm, seq)) ly FROM samples GROUP BY 1, 2),
seen AS (SELECT *, lag(lx) OVER w AS ex, lag(ly) OVER w AS ey, coalesce(lead(t) OVER w, t + 1) AS next_t, min(t) OVER (PARTITION BY object_id) AS birth FROM inst WINDOW w AS (PARTITION BY object_id ORDER BY t)),
each_cell AS (SELECT *, unnest(range(CAST(t AS BIGINT), CAST(next_t AS BIGINT))) AS tt FROM seen),
cells AS (SELECT object_id, CAST(tt - birth AS INTEGER) AS cell_no, CAST(tt AS INTEGER) AS t0, CAST(tt + 1 AS INTEGER) AS t1,
  CAST(CASE WHEN tt = t THEN least(x_lo, coalesce(ex, x_lo)) ELSE lx END AS BIGINT) AS x_lo, CAST(CASE WHEN tt = t THEN greatest(x_hi, coalesce(ex, x_hi)) ELSE lx END AS BIGINT) AS x_hi,
  CAST(CASE WHEN tt = t THEN least(y_lo, coalesce(ey, y_lo)) ELSE ly END AS BIGINT) AS y_lo, CAST(CASE WHEN tt = t THEN greatest(y_hi, coalesce(ey, y_hi)) ELSE ly END AS BIGINT) AS y_hi FROM each_cell)
"""
_REGIONS = """
inst AS (SELECT l_suppkey AS object_id, CAST((year(l_shipdate) - 1995) * 12 + month(l_shipdate) - 1 AS INTEGER) AS t,
         min(CAST(l_quantity AS BIGINT)) x_lo, max(CAST(l_quantity AS BIGINT)) x_hi, min(CAST(round(l_extendedprice * 100) AS BIGINT) // 1000) y_lo, max(CAST(round(l_extendedprice * 100) AS BIGINT) // 1000) y_hi FROM lineitem GROUP BY 1, 2),
seen AS (SELECT *, coalesce(lead(t) OVER (PARTITION BY object_id ORDER BY t), t + 1) AS next_t, min(t) OVER (PARTITION BY object_id) AS birth FROM inst),
cells AS (SELECT object_id, CAST(tt - birth AS INTEGER) AS cell_no, CAST(tt AS INTEGER) AS t0, CAST(tt + 1 AS INTEGER) AS t1, x_lo, x_hi, y_lo, y_hi
          FROM (SELECT *, unnest(range(CAST(t AS BIGINT), CAST(next_t AS BIGINT))) AS tt FROM seen))
"""
CELLS = {"walk": f"{_WALK}, {_STEP}", "customers": f"{_CUSTOMERS}, {_STEP}", "conversations": f"{_CONVERSATIONS}, {_STEP}", "regions": _REGIONS}
_VOLUME = "(x_hi - x_lo) * (y_hi - y_lo) * (t1 - t0)"
_HULL = "min(t0) AS t0, max(t1) AS t1, min(x_lo) AS x_lo, max(x_hi) AS x_hi, min(y_lo) AS y_lo, max(y_hi) AS y_hi"
#: Uniform pieces of the walk archive, used as a box table by query tests.
BOXES4 = f"""
pieces AS (SELECT *, ntile(4) OVER (PARTITION BY object_id ORDER BY cell_no) - 1 AS piece_no FROM cells),
boxes AS (SELECT object_id, CAST(piece_no AS INTEGER) AS piece_no, {_HULL} FROM pieces GROUP BY object_id, piece_no)
"""


def cells(archive: str) -> str:
    return f"WITH {CELLS[archive]} SELECT * FROM cells"


def lifetimes(archive: str) -> str:
    return f"WITH {CELLS[archive]} SELECT object_id, min(t0) AS t_birth, max(t1) AS t_death, count(*) AS n_cells FROM cells GROUP BY 1"


def alive(archive: str) -> str:
    return f"WITH {CELLS[archive]} SELECT t0 AS t, count(DISTINCT object_id) AS alive FROM cells GROUP BY 1"


def single(archive: str) -> str:
    return f"WITH {CELLS[archive]} SELECT object_id, 0 AS piece_no, {_HULL} FROM cells GROUP BY 1"


def exact(archive: str) -> str:
    return f"WITH {CELLS[archive]} SELECT object_id, cell_no AS piece_no, t0, t1, x_lo, x_hi, y_lo, y_hi FROM cells"


def uniform(archive: str) -> str:
    return f"WITH {CELLS[archive]}, {BOXES4} SELECT * FROM boxes"


def empty(archive: str) -> str:
    return f"""WITH {CELLS[archive]}, b AS (SELECT object_id, {_HULL} FROM cells GROUP BY 1)
SELECT object_id, CAST({_VOLUME} AS BIGINT) AS box_volume, exact_volume, CAST({_VOLUME} - exact_volume AS BIGINT) AS empty
FROM b JOIN (SELECT object_id, CAST(sum({_VOLUME}) AS BIGINT) AS exact_volume FROM cells GROUP BY 1) USING (object_id)"""


def stats(archive: str) -> str:
    return f"""WITH {CELLS[archive]}, life AS (SELECT object_id, max(t1) - min(t0) AS life, count(*) AS n FROM cells GROUP BY 1),
al AS (SELECT t0, count(DISTINCT object_id) AS a FROM cells GROUP BY 1),
fn AS (SELECT object_id, sum(new) AS f FROM (SELECT object_id, CASE WHEN lag((x_lo, x_hi, y_lo, y_hi)) OVER w IS NOT DISTINCT FROM (x_lo, x_hi, y_lo, y_hi) AND row_number() OVER w > 1 THEN 0 ELSE 1 END AS new FROM cells WINDOW w AS (PARTITION BY object_id ORDER BY cell_no)) GROUP BY 1)
SELECT (SELECT count(*) FROM life) AS objects, (SELECT CAST(sum(n) AS BIGINT) FROM life) AS cells, (SELECT CAST(sum(life) * 100 // count(*) AS BIGINT) FROM life) AS mean_lifetime_x100,
 (SELECT CAST(sum(a) * 100 // count(*) AS BIGINT) FROM al) AS mean_alive_x100, (SELECT CAST(sum(f) AS BIGINT) FROM fn) AS functions, (SELECT CAST(sum(f) * 100 // count(*) AS BIGINT) FROM fn) AS functions_per_object_x100"""


PIECEWISE = f"""WITH {_WALK}, inst AS (SELECT object_id, t, arg_max(x, (tm, seq)) px, arg_max(y, (tm, seq)) py FROM samples GROUP BY 1, 2),
seg AS (SELECT *, lead(t) OVER w AS nt, lead(px) OVER w AS qx, lead(py) OVER w AS qy, row_number() OVER w - 1 AS n, count(*) OVER (PARTITION BY object_id) AS c FROM inst WINDOW w AS (PARTITION BY object_id ORDER BY t))
SELECT object_id, CAST(n AS INTEGER) AS piece_no, t AS t0, CAST(coalesce(nt, t + 1) AS INTEGER) AS t1, CAST(least(px, coalesce(qx, px)) AS BIGINT) AS x_lo, CAST(greatest(px, coalesce(qx, px)) AS BIGINT) AS x_hi,
 CAST(least(py, coalesce(qy, py)) AS BIGINT) AS y_lo, CAST(greatest(py, coalesce(qy, py)) AS BIGINT) AS y_hi FROM seg WHERE nt IS NOT NULL OR c = 1"""


def _optimal(archive: str, k: int, weight: str = "1") -> str:
    """Common tables up to lv1..lvk: least volume of the first i cells in that many pieces."""
    spread = "(max(b.x_hi) OVER w - min(b.x_lo) OVER w) * (max(b.y_hi) OVER w - min(b.y_lo) OVER w)"
    out = f"""WITH {CELLS[archive]}, one AS (SELECT a.object_id, a.cell_no AS j, b.cell_no + 1 AS i, CAST({spread} * sum({weight}) OVER w AS BIGINT) AS v
FROM cells a JOIN cells b ON a.object_id = b.object_id AND b.cell_no >= a.cell_no WINDOW w AS (PARTITION BY a.object_id, a.cell_no ORDER BY b.cell_no)),
n AS (SELECT object_id, max(cell_no) + 1 AS n FROM cells GROUP BY 1), lv1 AS (SELECT object_id, i, v FROM one WHERE j = 0)"""
    for p in range(2, k + 1):
        out += f", lv{p} AS (SELECT l.object_id, o.i, min(l.v + o.v) AS v FROM lv{p - 1} l JOIN one o ON l.object_id = o.object_id AND l.i = o.j GROUP BY 1, 2)"
    return out


def optimal_curve(archive: str, k: int, weight: str = "1") -> str:
    parts = [f"SELECT object_id, {p} AS k, CAST(v AS BIGINT) AS volume FROM lv{p} JOIN n USING (object_id) WHERE i = n" for p in range(1, k + 1)]
    return _optimal(archive, k, weight) + " " + " UNION ALL ".join(parts)


def greedy_curve(archive: str, k: int) -> str:
    """The leftmost cheapest neighbouring pair merged, step by step, on a list of boxes for each object."""
    vol = "({b}.xh - {b}.xl) * ({b}.yh - {b}.yl) * ({b}.d)"
    hull = "{'xl': least(a.xl, b.xl), 'xh': greatest(a.xh, b.xh), 'yl': least(a.yl, b.yl), 'yh': greatest(a.yh, b.yh), 'd': a.d + b.d}"
    a_hull = hull.replace("a.", "s[i].").replace("b.", "s[i + 1].")
    grow = f"(greatest(s[i].xh, s[i+1].xh) - least(s[i].xl, s[i+1].xl)) * (greatest(s[i].yh, s[i+1].yh) - least(s[i].yl, s[i+1].yl)) * (s[i].d + s[i+1].d) - {vol.replace('{b}', 's[i]')} - {vol.replace('{b}', 's[i+1]')}"
    merged = a_hull.replace("s[i + 1]", "s[p + 1]").replace("s[i]", "s[p]")
    return f"""WITH RECURSIVE {CELLS[archive]}, st AS (
  SELECT object_id, list({{'xl': x_lo, 'xh': x_hi, 'yl': y_lo, 'yh': y_hi, 'd': CAST(t1 - t0 AS BIGINT)}} ORDER BY cell_no) AS s FROM cells GROUP BY 1
  UNION ALL
  SELECT object_id, list_concat(list_append(s[1 : p - 1], {merged}), s[p + 2 :]) FROM (
    SELECT object_id, s, list_position(w, list_min(w)) AS p FROM (SELECT object_id, s, list_transform(range(1, len(s)), lambda i: {grow}) AS w FROM st WHERE len(s) > 1)))
SELECT object_id, CAST(len(s) AS INTEGER) AS k, CAST(list_sum(list_transform(s, lambda b: {vol.replace('{b}', 'b')})) AS BIGINT) AS volume FROM st WHERE len(s) <= {k}"""


def _marginals(archive: str, k: int) -> str:
    return _optimal(archive, k) + ", cur AS (" + " UNION ALL ".join(f"SELECT object_id, {p} AS k, CAST(v AS BIGINT) AS volume FROM lv{p} JOIN n USING (object_id) WHERE i = n" for p in range(1, k + 1)) + """),
mg0 AS (SELECT object_id, k, lag(volume) OVER (PARTITION BY object_id ORDER BY k) - volume AS m FROM cur),
mg AS (SELECT object_id, k, m, min(m) OVER (PARTITION BY object_id ORDER BY k) AS e FROM mg0 WHERE k > 1),
rk AS (SELECT *, row_number() OVER (ORDER BY e DESC, object_id, k) AS rank, sum(m) OVER (ORDER BY e DESC, object_id, k ROWS UNBOUNDED PRECEDING) AS saved FROM mg)"""


def marginals(archive: str, k: int) -> str:
    return _marginals(archive, k) + " SELECT object_id, k, m, e, CAST(rank AS BIGINT) AS rank, CAST(saved AS BIGINT) AS saved FROM rk"


def greedy_assignment(archive: str, k: int, pct: int) -> str:
    return _marginals(archive, k) + f", bd AS (SELECT count(*) * {pct} // 100 AS extra FROM n) SELECT n.object_id, CAST(1 + coalesce(g.c, 0) AS INTEGER) AS k FROM n LEFT JOIN (SELECT object_id, count(*) AS c FROM rk, bd WHERE rank <= extra GROUP BY 1) g USING (object_id)"


def curve_of_budgets(archive: str, k: int, budgets: list[int]) -> str:
    values = ", ".join(f"({b})" for b in budgets)
    return _marginals(archive, k) + f""", bs(extra) AS (VALUES {values}), v1 AS (SELECT sum(volume) AS v, count(*) AS n FROM cur WHERE k = 1),
s AS (SELECT extra, coalesce((SELECT sum(m) FROM rk WHERE rank <= extra), 0) AS saved FROM bs)
SELECT CAST(extra AS BIGINT) AS extra, CAST(n + extra AS BIGINT) AS total_boxes, CAST(v - saved AS BIGINT) AS volume, CAST(saved - coalesce(lag(saved) OVER (ORDER BY extra), 0) AS BIGINT) AS step_reduction,
 CAST(saved AS BIGINT) AS cum_reduction, CAST(10000 * saved // v AS BIGINT) AS pct_x100 FROM s, v1"""


def optimal_volumes(archive: str, k: int, pct: int) -> str:
    """Least total volume for every number of extra boxes up to pct percent of the objects, one object a step."""
    return _optimal(archive, k).replace("WITH", "WITH RECURSIVE", 1) + ", cur AS (" + " UNION ALL ".join(f"SELECT object_id, {p} AS k, CAST(v AS BIGINT) AS volume FROM lv{p} JOIN n USING (object_id) WHERE i = n" for p in range(1, k + 1)) + f"""),
pick AS MATERIALIZED (SELECT *, dense_rank() OVER (ORDER BY object_id) AS r FROM cur), most AS (SELECT max(r) * {pct} // 100 AS e, max(r) AS r FROM pick),
dp AS (SELECT CAST(0 AS BIGINT) AS r, CAST(0 AS BIGINT) AS e, CAST(0 AS HUGEINT) AS v
       UNION ALL SELECT d.r + 1, d.e + p.k - 1, min(d.v + p.volume) FROM dp d JOIN pick p ON p.r = d.r + 1 JOIN most ON d.e + p.k - 1 <= most.e GROUP BY 1, 2)
SELECT dp.e AS extra, CAST(v AS BIGINT) AS volume FROM dp JOIN most ON dp.r = most.r"""


def signals(archive: str, select: str = "SELECT object_id, volume, lifetime, n_functions, distance, turns FROM sg") -> str:
    return f"""WITH {CELLS[archive]}, a AS (SELECT *, x_lo + x_hi AS cx, y_lo + y_hi AS cy FROM cells),
b AS (SELECT *, cx - lag(cx) OVER w AS dx, cy - lag(cy) OVER w AS dy, CASE WHEN row_number() OVER w > 1 AND lag((x_lo, x_hi, y_lo, y_hi)) OVER w IS NOT DISTINCT FROM (x_lo, x_hi, y_lo, y_hi) THEN 0 ELSE 1 END AS new FROM a WINDOW w AS (PARTITION BY object_id ORDER BY cell_no)),
c AS (SELECT *, CASE WHEN dx * lag(dx) OVER w < 0 OR dy * lag(dy) OVER w < 0 THEN 1 ELSE 0 END AS turn FROM b WINDOW w AS (PARTITION BY object_id ORDER BY cell_no)),
sg AS (SELECT object_id, CAST((max(x_hi) - min(x_lo)) * (max(y_hi) - min(y_lo)) * (max(t1) - min(t0)) AS BIGINT) AS volume, CAST(max(t1) - min(t0) AS BIGINT) AS lifetime, CAST(sum(new) AS BIGINT) AS n_functions,
  CAST(sum(coalesce(abs(dx) + abs(dy), 0)) AS BIGINT) AS distance, CAST(sum(turn) AS BIGINT) AS turns FROM c GROUP BY 1) {select}"""


def candidates(archive: str, sample: int, seed: int, tau_lifetime: float) -> str:
    return signals(archive, f""", dr AS (SELECT * FROM sg ORDER BY (object_id * 2654435761 + {seed}) % 4294967296, object_id LIMIT {sample}), av AS (SELECT avg(volume) v, avg(lifetime) l FROM dr)
SELECT object_id, volume, lifetime, n_functions, distance, turns, CASE WHEN volume < v THEN 'volume' WHEN lifetime < {tau_lifetime} * l THEN 'lifetime' END AS skip_reason, NOT (volume < v OR lifetime < {tau_lifetime} * l) AS kept FROM sg, av""")


def excluded(archive: str, sample: int, seed: int) -> str:
    return f"""WITH c AS ({candidates(archive, sample, seed, 0)}) SELECT round(100 * avg(CASE WHEN kept THEN 0 ELSE 1 END), 3) AS excluded_pct,
 round(100 * CAST(sum(CASE WHEN kept THEN 0 ELSE volume END) AS DOUBLE) / CAST(sum(volume) AS DOUBLE), 3) AS excluded_volume_pct FROM c"""


def restricted(archive: str, a: int, b: int) -> str:
    return f"WITH {CELLS[archive]} SELECT * FROM cells WHERE object_id IN (SELECT object_id FROM cells WHERE t0 < {b} AND t1 > {a})"


def queries_cte(n: int, length: int, varied: bool, instants: int, side: int = 1000) -> str:
    span = f"1 + query_id % {length}" if varied else str(length)
    return f"""q AS (SELECT query_id, (query_id * 7919 + 13) % {10_000 - side} AS qx_lo, (query_id * 7919 + 13) % {10_000 - side} + {side} AS qx_hi, (query_id * 104729 + 71) % {10_000 - side} AS qy_lo, (query_id * 104729 + 71) % {10_000 - side} + {side} AS qy_hi,
 (query_id * 31 + 7) % {max(1, instants - length)} AS q1, (query_id * 31 + 7) % {max(1, instants - length)} + ({span}) - 1 AS q2 FROM range({n}) r(query_id))"""


_MEETS = "t0 <= q2 AND t1 > q1 AND x_lo <= qx_hi AND x_hi >= qx_lo AND y_lo <= qy_hi AND y_hi >= qy_lo"
_INSIDE = "t0 >= q1 AND t1 - 1 <= q2 AND x_lo >= qx_lo AND x_hi <= qx_hi AND y_lo >= qy_lo AND y_hi <= qy_hi"


def range_candidates(length: int, varied: bool, n: int, side: int = 1000) -> str:
    return f"WITH {CELLS['walk']}, {BOXES4}, {queries_cte(n, length, varied, 120, side)} SELECT query_id, object_id, bool_or({_INSIDE}) AS definite FROM boxes, q WHERE {_MEETS} GROUP BY 1, 2"


def verified(length: int, n: int, side: int) -> str:
    return f"""WITH {CELLS['walk']}, {BOXES4}, {queries_cte(n, length, False, 120, side)}, c AS (SELECT query_id, object_id, bool_or({_INSIDE}) AS definite FROM boxes, q WHERE {_MEETS} GROUP BY 1, 2),
a AS (SELECT DISTINCT query_id, object_id FROM cells, q WHERE {_MEETS})
SELECT query_id, count(*) AS candidates, count(*) FILTER (definite) AS definite, count(a.object_id) AS answers, count(*) - count(a.object_id) AS false_hits FROM c LEFT JOIN a USING (query_id, object_id) GROUP BY 1"""


POINTS = "p AS (SELECT point_id, (point_id * 7919 + 5) % 10000 AS px, (point_id * 104729 + 3) % 10000 AS py, CAST((point_id * 31) % 100 + 5 AS INTEGER) AS pt FROM range(40) r(point_id))"
_GAPX, _GAPY = "greatest(x_lo - px, px - x_hi, 0)", "greatest(y_lo - py, py - y_hi, 0)"
NEAREST = f"""WITH {CELLS['walk']}, {POINTS}, d AS (SELECT point_id, object_id, CAST({_GAPX} * {_GAPX} + {_GAPY} * {_GAPY} AS BIGINT) AS distance2 FROM cells, p WHERE t0 <= pt AND pt < t1)
SELECT point_id, CAST(r AS INTEGER) AS rank, object_id, distance2 FROM (SELECT *, row_number() OVER (PARTITION BY point_id ORDER BY distance2, object_id) AS r FROM d) WHERE r <= 3"""
AS_OF = f"WITH {_WALK}, i(at_t) AS (VALUES (10), (60), (110)) SELECT object_id, at_t, arg_max(x, (t, tm, seq)) AS x, arg_max(y, (t, tm, seq)) AS y FROM samples JOIN i ON t <= at_t GROUP BY 1, 2"
COPRESENT = f"WITH {_REGIONS} SELECT a.t0 AS t, a.object_id AS a, b.object_id AS b FROM cells a JOIN cells b ON a.t0 = b.t0 AND a.object_id < b.object_id AND a.x_lo <= b.x_hi AND a.x_hi >= b.x_lo AND a.y_lo <= b.y_hi AND a.y_hi >= b.y_lo"
UPDATES = f"WITH {CELLS['walk']}, {BOXES4} SELECT t0 AS t, 1 AS op, object_id, piece_no, x_lo, x_hi, y_lo, y_hi FROM boxes UNION ALL SELECT t1, 0, object_id, piece_no, x_lo, x_hi, y_lo, y_hi FROM boxes"
MEASURES = f"WITH {CELLS['walk']}, {BOXES4}, v AS (SELECT x_hi - x_lo AS w, y_hi - y_lo AS h, t1 - t0 AS d FROM boxes) SELECT count(*) AS boxes, CAST(sum(w * h * d) AS BIGINT) AS volume, CAST(sum(2 * (w * h + w * d + h * d)) AS BIGINT) AS surface, CAST(sum(w + h + d) AS BIGINT) AS margin FROM v"
PREDICT = f"""WITH {CELLS['walk']}, {BOXES4}, v AS (SELECT x_hi - x_lo AS w, y_hi - y_lo AS h, CAST(t1 - t0 AS BIGINT) AS d FROM boxes)
SELECT count(*) AS pages, round(sum(least(1.0, (w + 1000) / 10000.0::DOUBLE) * least(1.0, (h + 1000) / 10000.0::DOUBLE) * least(1.0, (d + 2) / 120.0::DOUBLE)), 6) AS accesses,
 round(sum(w * h * d) / 12000000000.0::DOUBLE, 6) AS volume_part, round(sum(w * h * 2 + w * 1000 * d + 1000 * h * d) / 12000000000.0::DOUBLE, 6) AS surface_part FROM v"""
_TOTALS = f"cv AS (SELECT object_id, {_HULL} FROM cells GROUP BY 1), tot AS (SELECT object_id, CAST({_VOLUME} AS BIGINT) AS volume FROM cv)"
ROLLUP = f"WITH {CELLS['customers']}, {_TOTALS} SELECT r_name, n_name, count(*) AS objects, CAST(sum(volume) AS BIGINT) AS volume FROM tot JOIN customer ON c_custkey = object_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY ROLLUP (r_name, n_name)"
CUBE = f"WITH {CELLS['customers']}, {_TOTALS} SELECT r_name, c_mktsegment, count(*) AS objects, CAST(sum(volume) AS BIGINT) AS volume FROM tot JOIN customer ON c_custkey = object_id JOIN nation ON n_nationkey = c_nationkey JOIN region ON r_regionkey = n_regionkey GROUP BY CUBE (r_name, c_mktsegment)"
TOPK = f"WITH {CELLS['customers']}, {_TOTALS}, e AS (SELECT object_id, CAST(sum({_VOLUME}) AS BIGINT) AS own FROM cells GROUP BY 1) SELECT object_id, volume - own AS empty FROM tot JOIN e USING (object_id) ORDER BY empty DESC, object_id LIMIT 20"
HEAVIEST = f"WITH {CELLS['regions']}, {_TOTALS} SELECT n_name, arg_max(object_id, (volume, -object_id)) AS object_id, max(volume) AS volume FROM tot JOIN supplier ON s_suppkey = object_id JOIN nation ON n_nationkey = s_nationkey GROUP BY 1"
SEMI = f"WITH {CELLS['walk']}, {BOXES4}, {queries_cte(20, 10, False, 120)} SELECT object_id FROM (SELECT DISTINCT object_id FROM cells) o WHERE object_id IN (SELECT object_id FROM boxes, q WHERE {_MEETS})"
ANTI = SEMI.replace("object_id IN", "object_id NOT IN")
SETOPS = f"""WITH {CELLS['walk']}, {BOXES4}, {queries_cte(2, 60, False, 120, 4000)}, c AS (SELECT DISTINCT query_id, object_id FROM boxes, q WHERE {_MEETS}), a AS (SELECT DISTINCT query_id, object_id FROM cells, q WHERE {_MEETS})
SELECT 'both' AS kind, object_id FROM (SELECT object_id FROM c WHERE query_id = 0 INTERSECT SELECT object_id FROM c WHERE query_id = 1) UNION ALL SELECT 'false hit', object_id FROM (SELECT query_id, object_id FROM c EXCEPT SELECT query_id, object_id FROM a)"""
_UPD = "u AS (SELECT user_id AS object_id, ts, CAST(round(value * 100) AS BIGINT) AS x FROM events)"
TUMBLING = f"WITH {_UPD} SELECT object_id, date_trunc('day', ts) AS start, date_trunc('day', ts) + INTERVAL 1 DAY AS stop, count(*) AS n, min(x) AS x_lo, max(x) AS x_hi FROM u GROUP BY 1, 2"
SLIDING = f"WITH {_UPD}, w AS (SELECT *, date_trunc('day', ts) - to_days(CAST(k AS INTEGER)) AS start FROM u, range(2) r(k)) SELECT object_id, start, start + INTERVAL 2 DAY AS stop, count(*) AS n, min(x) AS x_lo, max(x) AS x_hi FROM w GROUP BY 1, 2"
SESSION = f"""WITH {_UPD}, g AS (SELECT *, CASE WHEN ts - lag(ts) OVER w <= INTERVAL 12 HOUR THEN 0 ELSE 1 END AS new FROM u WINDOW w AS (PARTITION BY object_id ORDER BY ts)),
s AS (SELECT *, sum(new) OVER (PARTITION BY object_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS no FROM g) SELECT object_id, min(ts) AS start, max(ts) + INTERVAL 12 HOUR AS stop, count(*) AS n, min(x) AS x_lo, max(x) AS x_hi FROM s GROUP BY object_id, no"""
ONLINE_PIECEWISE = f"""WITH {_WALK}, e AS (SELECT object_id, t, arg_max(x, (tm, seq)) px, arg_max(y, (tm, seq)) py, min(x) a, max(x) b, min(y) c, max(y) d FROM samples GROUP BY 1, 2),
l AS (SELECT *, lag(t) OVER w AS pt, lag(px) OVER w AS ox, lag(py) OVER w AS oy FROM e WINDOW w AS (PARTITION BY object_id ORDER BY t))
SELECT object_id, pt AS t0, t AS t1, CAST(least(a, ox) AS BIGINT) AS x_lo, CAST(greatest(b, ox) AS BIGINT) AS x_hi, CAST(least(c, oy) AS BIGINT) AS y_lo, CAST(greatest(d, oy) AS BIGINT) AS y_hi FROM l WHERE pt IS NOT NULL"""
_DIMS = "cells AS (SELECT CAST(label AS BIGINT) AS object_id, row_number() OVER (PARTITION BY label ORDER BY vec_id) - 1 AS cell_no, CAST(floor(embedding[1]::DOUBLE * 1000) AS BIGINT) AS a, CAST(floor(embedding[2]::DOUBLE * 1000) AS BIGINT) AS b, CAST(floor(embedding[3]::DOUBLE * 1000) AS BIGINT) AS c FROM embeddings)"
DIMS = f"WITH {_DIMS} SELECT object_id, count(*) AS n_cells, min(a) AS a_lo, max(a) AS a_hi, min(b) AS b_lo, max(b) AS b_hi, min(c) AS c_lo, max(c) AS c_hi, CAST((max(a) - min(a)) * (max(b) - min(b)) * (max(c) - min(c)) * count(*) AS BIGINT) AS volume FROM cells GROUP BY 1"
STATIC = "SELECT count(*) AS objects, count(*) FILTER (WHERE n_chars >= 0) AS zero_volume, CAST(sum(n_chars) AS BIGINT) AS x_sum, CAST(sum(coalesce(len(string_split(text, ' ')), 0)) AS BIGINT) AS y_sum FROM documents"
QUANTILES = f"WITH {CELLS['customers']}, {_TOTALS} SELECT round(quantile_cont(volume, 0.25), 3) AS q25, round(quantile_cont(volume, 0.5), 3) AS q50, round(quantile_cont(volume, 0.75), 3) AS q75 FROM tot"
PER_SLAB = f"WITH {CELLS['walk']} SELECT CAST(t0 // 16 AS BIGINT) AS slab, count(DISTINCT object_id) AS objects FROM cells GROUP BY 1"
TEXTS = f"WITH {CELLS['walk']}, {BOXES4} SELECT concat_ws('-', object_id, piece_no) AS piece, CAST(length(concat_ws('-', object_id, piece_no)) AS INTEGER) AS n, CAST(json_object('t0', t0, 't1', t1) AS VARCHAR) AS box FROM boxes"
LOOKUP = _optimal("walk", 2) + " SELECT object_id, CAST(v AS BIGINT) AS v2 FROM lv2 JOIN n USING (object_id) WHERE i = n"
