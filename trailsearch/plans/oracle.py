"""The same results in plain SQL, built from a few named relations. Used only to check the engine.

The bounds are formulated independently of the engine: each data point carries its box's gap, and means are taken over
aligned stretches of points.
"""

from __future__ import annotations

from ..sources.curves import curve_cells

PAD, CAP = "0.3::DOUBLE", 64


def with_(*parts: str) -> str:
    return "WITH RECURSIVE " + ",\n".join(parts)


def _fold(x: str) -> str:
    y = f"({x} - 2 * floor({x} / 2))"
    return f"CASE WHEN {y} > 1 THEN 2 - {y} ELSE {y} END"


def _start(d: int) -> str:
    return f"(('0x' || substr(md5(seq_id), {2 * d + 1}, 2))::INTEGER / 255::DOUBLE)"


def walk(rows: str, order: str, divisors: list[float], out: str = "points") -> str:
    run = ", ".join(f"sum(s{d}) OVER w AS r{d}" for d in range(3))
    xs = ", ".join(f"{_start(d)} + r{d}::DOUBLE / {v}::DOUBLE AS y{d}" for d, v in enumerate(divisors))
    folded = ", ".join(f"{_fold(f'y{d}')} AS x{d}" for d in range(3))
    return f"""{out}_r AS (SELECT seq_id, row_number() OVER w AS pos, {run} FROM ({rows}) WINDOW w AS (PARTITION BY seq_id ORDER BY {order} ROWS UNBOUNDED PRECEDING)),
{out}_y AS (SELECT seq_id, pos, {xs} FROM {out}_r),
{out} AS (SELECT seq_id, pos, {folded} FROM {out}_y)"""


K = "regexp_extract(props, '\"k\": *([0-9]+)', 1)::INTEGER"
EV_STEPS = f"SELECT user_id::VARCHAR AS seq_id, ts, event_id, least(round(value * 100)::BIGINT, 25000) - 4900 AS s0, 2 * {K} - 99 AS s1, 2 * hour(ts) - 23 AS s2 FROM events"
SUP_ORDER = "l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice"
LI_STEPS = "SELECT l_suppkey::VARCHAR || l_returnflag || l_linestatus AS seq_id, l_shipdate, l_orderkey, l_linenumber, l_partkey, l_extendedprice, 2 * l_quantity::BIGINT - 51 AS s0, round(l_extendedprice * 100)::BIGINT - 5250000 AS s1, round(l_discount * 100)::BIGINT - 5 AS s2 FROM lineitem"


def ev_walk(f: int = 1, out: str = "points") -> str:
    return walk(EV_STEPS, "ts, event_id", [f * 100000, f * 1200, f * 300], out)


def li_grp(f: int = 1, out: str = "points") -> str:
    return walk(LI_STEPS, SUP_ORDER, [f * 1100, f * 100000000, f * 120], out)


def numbered(rows: str, order: str, out: str = "points") -> str:
    return f"{out} AS (SELECT seq_id, row_number() OVER (PARTITION BY seq_id ORDER BY {order}) AS pos, x0, x1, x2 FROM ({rows}))"


EV_RAW = numbered(f"SELECT user_id::VARCHAR AS seq_id, ts, event_id, least(value, 250) / 250 AS x0, {K} / 99 AS x1, hour(ts) / 23 AS x2 FROM events", "ts, event_id")
LI_SUP = numbered(f"SELECT l_suppkey::VARCHAR AS seq_id, {SUP_ORDER}, l_quantity / 50 AS x0, l_extendedprice / 105000 AS x1, l_discount / 0.10::DOUBLE AS x2 FROM lineitem", SUP_ORDER)


def ev_frac(out: str = "points") -> str:
    """Midpoint displacement: rows of segments a..b (from 0) with both ends' values; a left half ends at the displaced middle."""
    ends = ", ".join(f"s.x{d} AS a{d}, e.x{d} AS b{d}" for d in range(3))
    mids = ", ".join(f"least(1::DOUBLE, greatest(0::DOUBLE, (t.a{d} + t.b{d}) / 2 + t.dev * r.x{d})) AS y{d}" for d in range(3))
    halves = ", ".join(f"CASE WHEN h.l THEN a{d} ELSE y{d} END, CASE WHEN h.l THEN y{d} ELSE b{d} END" for d in range(3))
    low, high = (", ".join(f"{c}{d} AS x{d}" for d in range(3)) for c in "ab")
    return f"""{EV_RAW.replace("points AS", f"{out}_v AS", 1)},
{out}_m AS (SELECT seq_id, max(pos) AS m FROM {out}_v GROUP BY seq_id),
{out}_t AS (
  SELECT s.seq_id, 0::BIGINT AS a, m - 1 AS b, 0.4::DOUBLE AS dev, false AS lft, {ends} FROM {out}_m z JOIN {out}_v s ON s.seq_id = z.seq_id AND s.pos = 1 JOIN {out}_v e ON e.seq_id = z.seq_id AND e.pos = m
  UNION ALL
  SELECT seq_id, CASE WHEN h.l THEN a ELSE mid END, CASE WHEN h.l THEN mid ELSE b END, dev * 0.5::DOUBLE, h.l, {halves}
  FROM (SELECT t.*, (t.a + t.b) // 2 AS mid, {mids} FROM {out}_t t JOIN {out}_v r ON r.seq_id = t.seq_id AND r.pos = (t.a + t.b) // 2 + 1 WHERE t.b - t.a > 1), (VALUES (true), (false)) AS h(l)),
{out} AS (SELECT seq_id, b + 1 AS pos, {high} FROM {out}_t WHERE lft OR a = 0 AND b + 1 = (SELECT m FROM {out}_m z WHERE z.seq_id = {out}_t.seq_id) UNION ALL SELECT seq_id, 1, {low} FROM {out}_t t JOIN {out}_m USING (seq_id) WHERE a = 0 AND b = m - 1 AND m > 1)"""


def or_cust(out: str = "points") -> str:
    rows = """SELECT o_custkey::VARCHAR AS seq_id, o_orderdate, o_orderkey, least(o_totalprice / 500000, 1) AS x0,
      coalesce(try_cast(substr(o_orderpriority, 1, 1) AS INTEGER) - 1, 0) / 4 AS x1, CASE o_orderstatus WHEN 'F' THEN 0 WHEN 'O' THEN 1 ELSE 2 END / 2 AS x2 FROM orders"""
    return numbered(rows, "o_orderdate, o_orderkey", out)


def draw(points: str = "points", out: str = "q", count: int = 20, seed: int = 42, lo: int = 12, hi: int = 40) -> str:
    return f"""{out}_s AS (SELECT seq_id, count(*) AS m, md5(seq_id || '|{seed}') AS g FROM {points} GROUP BY seq_id),
{out}_k AS (SELECT *, least(m, {lo} + ('0x' || substr(g, 9, 6))::BIGINT % {hi - lo + 1}) AS k FROM (SELECT * FROM {out}_s ORDER BY g, seq_id LIMIT {count})),
{out}_o AS (SELECT *, ('0x' || substr(g, 17, 6))::BIGINT % (m - k + 1) AS off FROM {out}_k),
{out} AS (SELECT 'q' || p.seq_id AS seq_id, p.pos - off AS pos, x0, x1, x2 FROM {points} p JOIN {out}_o o ON o.seq_id = p.seq_id AND p.pos > off AND p.pos <= off + k)"""


def cut(points: str = "points", out: str = "box", pad: str = PAD, dims: int = 3) -> str:
    low = ", ".join(f"least(c.l{d}, p.x{d}) AS a{d}, greatest(c.h{d}, p.x{d}) AS b{d}" for d in range(dims))
    cost = "(" + " * ".join(f"(b{d} - a{d} + {pad})" for d in range(dims)) + ") / (n + 1)"
    alone = " * ".join([pad] * dims)
    keep = ", ".join(f"CASE WHEN brk THEN x{d} ELSE a{d} END, CASE WHEN brk THEN x{d} ELSE b{d} END" for d in range(dims))
    agg = ", ".join(f"min(x{d}) AS lo{d}, max(x{d}) AS hi{d}" for d in range(dims))
    start, xs = ", ".join(f"x{d} AS l{d}, x{d} AS h{d}" for d in range(dims)), ", ".join(f"p.x{d}" for d in range(dims))
    return f"""{out}_c AS (
  SELECT seq_id, pos, 1 AS run, 1 AS n, {alone} AS cost, {start} FROM {points} WHERE pos = 1
  UNION ALL
  SELECT seq_id, pos, CASE WHEN brk THEN run + 1 ELSE run END, CASE WHEN brk THEN 1 ELSE n + 1 END, CASE WHEN brk THEN {alone} ELSE more END, {keep}
  FROM (SELECT *, more > cost OR n >= {CAP} AS brk FROM (SELECT *, {cost} AS more FROM (
    SELECT p.seq_id, p.pos, {xs}, c.run, c.n, c.cost, {low} FROM {out}_c c JOIN {points} p ON p.seq_id = c.seq_id AND p.pos = c.pos + 1)))),
{out}_p AS (SELECT p.*, c.run FROM {points} p JOIN {out}_c c USING (seq_id, pos)),
{out} AS (SELECT seq_id, run AS mbr_no, min(pos) AS start, count(*) AS n, {agg} FROM {out}_p GROUP BY seq_id, run)"""


def gap(q: str = "q", b: str = "b", dims: int = 3) -> str:
    one = [f"greatest(0, {q}.lo{d} - {b}.hi{d}, {b}.lo{d} - {q}.hi{d})" for d in range(dims)]
    return "sqrt(" + " + ".join(f"{x} * {x}" for x in one) + ")"


def gaps(short: str = "qbox", long: str = "box", out: str = "gaps") -> str:
    """Gaps of all boxes of the shorter side to all of the longer."""
    return f"{out} AS (SELECT q.seq_id AS sid, q.mbr_no AS sbox, q.n AS k, b.seq_id AS lid, b.mbr_no, b.start, b.n, {gap()} AS gap FROM {short} q CROSS JOIN {long} b)"


def stretches(long_points: str = "box_p", out: str = "stretch", src: str = "gaps") -> str:
    """(sid, sbox, lid, k, a, b, v): aligned stretches a..b of k points with the mean gap of their points."""
    return f"""{out}_f AS (SELECT g.sid, g.sbox, g.lid, p.pos, sum(g.gap) OVER (PARTITION BY g.sid, g.sbox, g.lid ORDER BY p.pos ROWS UNBOUNDED PRECEDING) AS f
  FROM {src} g JOIN {long_points} p ON p.seq_id = g.lid AND p.run = g.mbr_no),
{out}_m AS (SELECT seq_id AS lid, count(*) AS m FROM {long_points} GROUP BY seq_id),
{out}_a AS (SELECT sid, sbox, lid, k, start AS a FROM {src} UNION SELECT sid, sbox, lid, k, start + n - k FROM {src}),
{out} AS (SELECT s.sid, s.sbox, s.lid, s.k, s.a, s.a + s.k - 1 AS b, greatest(0::DOUBLE, e.f - coalesce(z.f, 0)) / s.k AS v
  FROM {out}_a s JOIN {out}_m m USING (lid) JOIN {out}_f e ON e.sid = s.sid AND e.sbox = s.sbox AND e.lid = s.lid AND e.pos = s.a + s.k - 1
  LEFT JOIN {out}_f z ON z.sid = s.sid AND z.sbox = s.sbox AND z.lid = s.lid AND z.pos = s.a - 1 WHERE s.a >= 1 AND s.a + s.k - 1 <= m.m)"""


def anchored(out: str = "anchor", src: str = "gaps", st: str = "stretch") -> str:
    """Every anchor's value and stretch: its own box if it has k points, else the cheapest stretch around it."""
    return f"""{out}_c AS (SELECT g.sid, g.sbox, g.lid, g.mbr_no, g.gap, s.v, s.a, s.b FROM {src} g JOIN {st} s ON s.sid = g.sid AND s.sbox = g.sbox AND s.lid = g.lid AND s.a <= g.start AND s.b >= g.start + g.n - 1 WHERE g.n < g.k),
{out}_l AS (SELECT *, min(v) OVER (PARTITION BY sid, sbox, lid, mbr_no) AS least FROM {out}_c),
{out} AS (SELECT sid, sbox, lid, mbr_no, any_value(gap) AS gap, min(least) AS v, min(a) AS a, arg_min(b, a) AS b FROM {out}_l WHERE v <= least + 1e-12 GROUP BY ALL
  UNION ALL SELECT sid, sbox, lid, mbr_no, gap, gap, start, start + n - 1 FROM {src} WHERE n >= k)""".replace("GROUP BY ALL", "GROUP BY sid, sbox, lid, mbr_no")


def slides(q: str = "q", p: str = "points", out: str = "slide") -> str:
    """(query_id, seq_id, shift, mean, k, m) of all full overlaps."""
    return f"""{out}_q AS (SELECT seq_id, count(*) AS k FROM {q} GROUP BY seq_id),
{out}_p AS (SELECT seq_id, count(*) AS m FROM {p} GROUP BY seq_id),
{out}_d AS (SELECT q.seq_id AS query_id, p.seq_id, p.pos - q.pos AS shift, avg(sqrt((p.x0 - q.x0) * (p.x0 - q.x0) + (p.x1 - q.x1) * (p.x1 - q.x1) + (p.x2 - q.x2) * (p.x2 - q.x2))) AS mean, count(*) AS c FROM {q} q CROSS JOIN {p} p GROUP BY ALL),
{out} AS (SELECT d.query_id, d.seq_id, shift, mean, k, m FROM {out}_d d JOIN {out}_q a ON a.seq_id = d.query_id JOIN {out}_p b ON b.seq_id = d.seq_id WHERE c = least(k, m))""".replace("GROUP BY ALL", "GROUP BY q.seq_id, p.seq_id, p.pos - q.pos")


def islands(src: str, keys: str, out: str = "runs") -> str:
    """Merged runs of (keys, a, b)."""
    return f"""{out}_n AS (SELECT *, CASE WHEN a > coalesce(max(b) OVER (PARTITION BY {keys} ORDER BY a, b ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), -1) + 1 THEN 1 ELSE 0 END AS nw FROM (SELECT DISTINCT {keys}, a, b FROM {src})),
{out}_i AS (SELECT *, sum(nw) OVER (PARTITION BY {keys} ORDER BY a, b ROWS UNBOUNDED PRECEDING) AS isl FROM {out}_n),
{out} AS (SELECT {keys}, min(a) AS a, max(b) AS b FROM {out}_i GROUP BY {keys}, isl)"""


BASE = [ev_walk(), draw(), cut(), cut("q", "qbox"), gaps(), stretches()]
BOUNDS = "bounds AS (SELECT g.sid AS query_id, g.lid AS seq_id, min(g.gap) AS bg, any_value(s.bn) AS bn FROM gaps g JOIN (SELECT sid, lid, min(v) AS bn FROM stretch GROUP BY sid, lid) s ON s.sid = g.sid AND s.lid = g.lid GROUP BY g.sid, g.lid)"
EXACT = "exact AS (SELECT query_id, seq_id, min(mean) AS d FROM slide GROUP BY query_id, seq_id)"
PAIRS = [*BASE, BOUNDS, slides(), EXACT, "pairs AS (SELECT b.query_id, b.seq_id, bg, bn, d FROM bounds b JOIN exact e USING (query_id, seq_id))"]


def eps_values(eps: list[float]) -> str:
    return "eps AS (SELECT unnest([" + ", ".join(f"{e}::DOUBLE" for e in eps) + "]) AS eps)"


def bounds(out: str = "bounds", src: str = "gaps", st: str = "stretch") -> str:
    return f"{out} AS (SELECT g.sid AS query_id, g.lid AS seq_id, min(g.gap) AS bg, any_value(s.bn) AS bn FROM {src} g JOIN (SELECT sid, lid, min(v) AS bn FROM {st} GROUP BY sid, lid) s ON s.sid = g.sid AND s.lid = g.lid GROUP BY g.sid, g.lid)"


def grown(out: str = "grown", src: str = "gaps") -> str:
    """(sid, sbox, lid, v): each anchor's value by greedy growth; the nearer neighbour first, the left one at ties."""
    return f"""{out}_g AS (
  SELECT sid, sbox, lid, k, mbr_no AS a, mbr_no AS b, n AS have, n * gap AS total FROM {src} WHERE n < k
  UNION ALL
  SELECT sid, sbox, lid, k, CASE WHEN lft THEN a - 1 ELSE a END, CASE WHEN lft THEN b ELSE b + 1 END, have + least(m, k - have), total + least(m, k - have) * g
  FROM (SELECT c.*, l.gap IS NOT NULL AND (r.gap IS NULL OR l.gap <= r.gap) AS lft, CASE WHEN l.gap IS NOT NULL AND (r.gap IS NULL OR l.gap <= r.gap) THEN l.gap ELSE r.gap END AS g,
      CASE WHEN l.gap IS NOT NULL AND (r.gap IS NULL OR l.gap <= r.gap) THEN l.n ELSE r.n END AS m
    FROM {out}_g c LEFT JOIN {src} l ON l.sid = c.sid AND l.sbox = c.sbox AND l.lid = c.lid AND l.mbr_no = c.a - 1
    LEFT JOIN {src} r ON r.sid = c.sid AND r.sbox = c.sbox AND r.lid = c.lid AND r.mbr_no = c.b + 1
    WHERE c.have < c.k AND (l.gap IS NOT NULL OR r.gap IS NOT NULL))),
{out} AS (SELECT sid, sbox, lid, total / k AS v FROM {out}_g WHERE have = k UNION ALL SELECT sid, sbox, lid, gap FROM {src} WHERE n >= k)"""


COUNTS = """counts AS (SELECT query_id, eps, count(*) AS total, count(*) FILTER (bg <= eps) AS by_gap, count(*) FILTER (bn <= eps) AS by_norm, count(*) FILTER (d <= eps) AS relevant,
  count(*) FILTER (d <= eps AND (bn > eps + 1e-9 OR bg > eps + 1e-9)) AS missed FROM pairs CROSS JOIN eps GROUP BY query_id, eps)"""


def curve_table(bits: int = 3) -> str:
    rows = ", ".join(f"('{c}', {x}, {y}, {k})" for c, x, y, k in curve_cells(bits))
    return f"curve AS (SELECT * FROM (VALUES {rows}) AS t(curve, cell_x, cell_y, k))"
