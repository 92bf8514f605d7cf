"""Costs and bounds as SQL over a few named tables, the same text for Spark and for the oracle.

Tables: a (hi, lo); ap (hi, lo, pos, od); d (id, od, ind); bo, bi: bounds by out- and in-degree; b1, b2: primary and secondary
bounds of the grid; nodes (key, id, deg). A name in braces is one of these. Counts are integers; model values are rounded.
"""

from __future__ import annotations

import math


def colored(table: str, column: str, bounds: str, out: str = "c") -> str:
    return f"SELECT s.*, b.k AS {out} FROM {table} s JOIN {bounds} b ON s.{column} >= b.lo_id AND s.{column} < b.hi_id"


IO_DEST = f"""SELECT CAST(sum(od - last) AS BIGINT) AS io FROM
(SELECT hi, c, max(od) AS od, max(pos) AS last FROM ({colored('{ap}', 'lo', '{bi}')}) GROUP BY hi, c)"""

IO_SOURCE = f"""SELECT CAST(coalesce(sum(last), 0) AS BIGINT) AS io FROM
(SELECT x.hi, x.c, max(x.last) AS last FROM (SELECT hi, c, max(pos) AS last FROM ({colored('{ap}', 'lo', '{bo}')}) GROUP BY hi, c) x
JOIN {{bo}} b ON x.hi >= b.lo_id AND x.hi < b.hi_id WHERE b.k <> x.c AND x.last >= 2 GROUP BY x.hi, x.c)"""

LOOKUPS_DEST = f"""SELECT CAST(sum(od - last) + (SELECT count(*) FROM {{a}}) - count(*) AS BIGINT) AS lookups FROM
(SELECT hi, c, max(od) AS od, max(pos) AS last FROM ({colored('{ap}', 'lo', '{bi}')}) GROUP BY hi, c)"""

LOOKUPS_SOURCE = "SELECT CAST((SELECT count(*) FROM {a}) - (SELECT count(*) FROM {d} WHERE od > 0) AS BIGINT) AS lookups"

LOOKUPS_GRID = f"""SELECT CAST(sum(od - last) + (SELECT count(*) FROM {{a}}) - count(*) AS BIGINT) AS lookups FROM
(SELECT hi, c, max(od) AS od, max(pos) AS last FROM ({colored('{ap}', 'lo', '{b1}')}) GROUP BY hi, c)"""

COLORS_PER_LIST = f"SELECT hi, count(DISTINCT c) AS colors FROM ({colored('{a}', 'lo', '{bi}')}) GROUP BY hi"

#: Distinct colours to the left of, and to the right of, each position.
COLOR_RUNS = f"""SELECT x.hi, x.pos, count(DISTINCT CASE WHEN y.pos < x.pos AND y.c <> x.c THEN y.c END) AS colors_left,
count(DISTINCT CASE WHEN y.pos > x.pos AND y.c <> o.k THEN y.c END) AS colors_right
FROM ({colored('{ap}', 'lo', '{bo}')}) x JOIN ({colored('{ap}', 'lo', '{bo}')}) y ON x.hi = y.hi
JOIN {{bo}} o ON x.hi >= o.lo_id AND x.hi < o.hi_id GROUP BY x.hi, x.pos"""



def positions(kind: str, form: str = "plain") -> str:
    """The I/O models counted position by position: colours to the left of each place of a list, and to its right but for the owner's.

    ``form`` for ranges of sources: ``plain``; ``indicator``, where the first place counts once as a local and the last of each colour once more;
    ``split``, with these two sums apart. Quadratic in list lengths; a check on small graphs.
    """
    if kind == "dest":
        return f"""WITH q AS ({colored('{ap}', 'lo', '{bi}')}) SELECT CAST(sum(n) AS BIGINT) AS io FROM (
SELECT x.hi, x.pos, count(DISTINCT y.c) AS n FROM q x JOIN q y ON y.hi = x.hi AND y.pos < x.pos AND y.c <> x.c GROUP BY x.hi, x.pos)"""
    if kind == "grid":
        return f"""WITH q AS ({colored('{ap}', 'lo', '{b1}', 'k')}),
f AS (SELECT sum(n) AS n FROM (SELECT x.hi, x.pos, count(DISTINCT y.k) AS n FROM q x JOIN q y ON y.hi = x.hi AND y.pos < x.pos AND y.k <> x.k GROUP BY x.hi, x.pos)),
r AS (SELECT x.hi, x.pos, count(DISTINCT v.j) AS n FROM q x JOIN {{b2}} o ON o.k = x.k AND x.hi >= o.lo_id AND x.hi < o.hi_id
JOIN q y ON y.hi = x.hi AND y.pos > x.pos JOIN {{b2}} v ON v.k = x.k AND y.lo >= v.lo_id AND y.lo < v.hi_id WHERE v.j <> o.j GROUP BY x.hi, x.pos)
SELECT CAST(coalesce((SELECT n FROM f), 0) + coalesce(sum(n), 0) + coalesce(sum(CASE WHEN pos = 1 THEN n END), 0) AS BIGINT) AS io FROM r"""
    total = {
        "plain": "sum(CASE WHEN pos = 1 THEN 2 * n ELSE n END)",
        "indicator": "sum(n) + (SELECT count(*) FROM z)",
        "split": "sum(CASE WHEN pos >= 2 THEN n ELSE 0 END) + sum(CASE WHEN pos = 1 THEN n ELSE 0 END) + (SELECT count(*) FROM z)",
    }[form]
    return f"""WITH q AS ({colored('{ap}', 'lo', '{bo}')}),
w AS (SELECT q.*, o.k AS own FROM q JOIN {{bo}} o ON q.hi >= o.lo_id AND q.hi < o.hi_id),
r AS (SELECT x.hi, x.pos, count(DISTINCT y.c) AS n FROM w x JOIN w y ON y.hi = x.hi AND y.pos > x.pos AND y.c <> x.own GROUP BY x.hi, x.pos),
z AS (SELECT hi, c FROM w WHERE c <> own GROUP BY hi, c HAVING max(pos) >= 2)
SELECT CAST(coalesce({total}, 0) AS BIGINT) AS io FROM r"""


#: The grid's model: the dest-like part over primary colours, and the source-like part over secondary ones.
IO_GRID = f"""WITH pk AS ({colored('{ap}', 'lo', '{b1}', 'k')}),
uk AS (SELECT hi, k, max(od) AS od, min(pos) AS first, max(pos) AS last FROM pk GROUP BY hi, k),
own AS (SELECT uk.*, b.j AS own FROM uk JOIN {{b2}} b ON uk.k = b.k AND uk.hi >= b.lo_id AND uk.hi < b.hi_id),
mj AS (SELECT own.hi, own.k, own.first, own.last, b.j, max(p.pos) AS mx FROM own JOIN {{ap}} p ON p.hi = own.hi
JOIN {{b2}} b ON b.k = own.k AND p.lo >= b.lo_id AND p.lo < b.hi_id WHERE b.j <> own.own GROUP BY own.hi, own.k, own.first, own.last, b.j)
SELECT CAST((SELECT sum(od - last) FROM uk) + coalesce((SELECT sum(greatest(0, least(mx - 1, last) - first + 1) +
CASE WHEN first = 1 AND mx > 1 THEN 1 ELSE 0 END) FROM mj), 0) AS BIGINT) AS io"""

#: The grid's companions as the method writes them.
IO_GRID_MEASURED = f"""WITH pk AS ({colored('{a}', 'lo', '{b1}', 'k')}),
loc AS (SELECT hi, k, min(lo) AS mn FROM pk GROUP BY hi, k),
own AS (SELECT loc.*, b.j AS own FROM loc JOIN {{b2}} b ON loc.k = b.k AND loc.hi >= b.lo_id AND loc.hi < b.hi_id),
hit AS (SELECT own.hi, own.k, own.own, b.j, v.lo AS v FROM own JOIN {{a}} v ON v.hi = own.hi AND v.lo > own.mn
JOIN {{b2}} b ON b.k = own.k AND v.lo >= b.lo_id AND v.lo < b.hi_id),
mx AS (SELECT hi, k, j, own, max(v) AS mx FROM hit GROUP BY hi, k, j, own),
un AS (SELECT hi, k, j, own, v AS x FROM hit UNION SELECT mx.hi, mx.k, mx.j, mx.own, pk.lo FROM mx JOIN pk ON pk.hi = mx.hi AND pk.k = mx.k AND pk.lo <= mx.mx),
big AS (SELECT hi, k, j FROM un GROUP BY hi, k, j HAVING count(*) >= 2),
sent AS (SELECT un.* FROM un JOIN big ON un.hi = big.hi AND un.k = big.k AND un.j = big.j
LEFT JOIN pk ON pk.hi = un.hi AND pk.k = un.k AND pk.lo = un.x WHERE un.own <> un.j OR pk.lo IS NULL)
SELECT CAST(count(*) AS BIGINT) AS io FROM sent"""

OWN = "SELECT d.od, b.k - 1 AS z FROM {d} d JOIN {bo} b ON d.id >= b.lo_id AND d.id < b.hi_id WHERE d.od > 0"

BOUND_EXPECTED = f"SELECT round(sum(z * (od - z + 1 + (z - 2) * pow(1 - CAST(1 AS DOUBLE) / z, od - 1))), 4) AS bound FROM ({OWN}) WHERE z >= 1"
BOUND_DET = f"SELECT CAST(sum(least((od - 1) * (od + 2) / 2, od * z)) AS BIGINT) AS bound FROM ({OWN})"
BOUND_PRIOR = "SELECT CAST(sum(least((od - 1) * (od + 2) / 2, od * ({p} - 1))) AS BIGINT) AS bound FROM {d} WHERE od > 0"


def io_rand(p: int) -> str:
    c = math.isqrt(p - 1) + 1
    return f"SELECT CAST({2 * c - 1} * count(*) AS BIGINT) AS io, CAST({c} * count(*) AS BIGINT) AS lookups FROM {{a}}"


def bound_grid(c1: int, c2: int) -> str:
    return f"SELECT round(sum(od * (least(od / CAST(2 AS DOUBLE), {c1}) + least(od / CAST(2 AS DOUBLE), {c2 - 1}))), 4) AS bound, round((2 * sqrt({c1 * c2}) - 1) * sum(od), 4) AS loose FROM {{d}}"


def powers(p: int) -> list[int]:
    return [1 << k for k in range(p.bit_length()) if 1 << k <= p]


def _values(rows: list[int], name: str) -> str:
    return " UNION ALL ".join(f"SELECT {r} AS {name}" for r in rows)


def xi_curve(p: int) -> str:
    return f"""SELECT c, round(sum(od * (least(od, c) + least(od, {p} / CAST(c AS DOUBLE)))) / count(*), 4) AS xi
FROM {{d}} CROSS JOIN ({_values(powers(p), 'c')}) GROUP BY c"""


def g_curve(p: int) -> str:
    return f"""SELECT y, round(y * sum(CASE WHEN od > y THEN od ELSE 0 END) / CAST(count(*) AS DOUBLE), 4) AS g,
round({p} / CAST(y AS DOUBLE) * sum(CASE WHEN od > {p} / CAST(y AS DOUBLE) THEN od ELSE 0 END) / count(*), 4) AS g_dual
FROM {{d}} CROSS JOIN ({_values(powers(p), 'y')}) GROUP BY y"""


def c_rule(p: int) -> str:
    edge = 2 * math.isqrt(p) - 1
    return f"""SELECT {edge} AS threshold, CAST(min(CASE WHEN od > 0 THEN od END) AS BIGINT) AS least_od, CAST(max(od) AS BIGINT) AS most_od,
CASE WHEN max(od) < {edge} THEN 'ends' WHEN min(CASE WHEN od > 0 THEN od END) >= {edge} THEN 'sqrt' ELSE 'search' END AS rule FROM {{d}}"""


def c_safety(p: int) -> str:
    root = math.isqrt(p)
    return f"""SELECT round(max(CASE WHEN c = {root} THEN xi END) / min(xi), 4) AS root_by_best, round(max(CASE WHEN c = 1 THEN xi END) / min(xi), 4) AS one_by_best,
max(CASE WHEN c = {root} THEN xi END) <= 2 * min(xi) AS root_safe, max(CASE WHEN c = 1 THEN xi END) <= {root} * min(xi) AS one_safe FROM ({xi_curve(p)})"""


#: Runs of equal (od, ind) in id order.
DIGEST = """SELECT min(id) AS start_id, count(*) AS run_len, CAST(min(od) AS BIGINT) AS od, CAST(min(ind) AS BIGINT) AS ind FROM (
SELECT id, od, ind, sum(fresh) OVER (PARTITION BY part ORDER BY id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS run, part FROM (
SELECT id, od, ind, CAST(floor(id / 65536) AS BIGINT) AS part, CASE WHEN lag(od) OVER w = od AND lag(ind) OVER w = ind THEN 0 ELSE 1 END AS fresh
FROM {d} WINDOW w AS (PARTITION BY CAST(floor(id / 65536) AS BIGINT) ORDER BY id))) GROUP BY part, run"""

SECOND_MOMENT = """SELECT CAST(sum(od * od) AS BIGINT) AS pi, CAST(count(*) AS BIGINT) AS n, CAST(sum(od) AS BIGINT) AS m,
round(ln(sum(od * od)) / ln(count(*)) - 1 - 2 * (ln(sum(od) / CAST(count(*) AS DOUBLE)) / ln(count(*))), 6) AS eps FROM {d}"""

#: The least memory in edges: an indivisible part of a list stands in one load.
MIN_MEMORY = f"""SELECT CAST(max(ind) AS BIGINT) AS dest_range, CAST(max(od) AS BIGINT) AS source_range, CAST(1 AS BIGINT) AS rand_grid,
(SELECT max(n) FROM (SELECT hi, k, count(*) AS n FROM ({colored('{a}', 'lo', '{b1}', 'k')}) GROUP BY hi, k)) AS seq_grid FROM {{d}}"""

#: The exponent of each method in n, over mean-degree exponent a, variance exponent eps and memory exponent r (in tenths).
RATES = """SELECT a, e, r, round((3 * (1 + a / CAST(10 AS DOUBLE)) - r / CAST(10 AS DOUBLE)) / 2, 4) AS rand_grid,
round(greatest(1 + a / CAST(10 AS DOUBLE), least(1 + 2 * a / CAST(10 AS DOUBLE) + e / CAST(10 AS DOUBLE), 2 + 2 * a / CAST(10 AS DOUBLE) - r / CAST(10 AS DOUBLE))), 4) AS source_range,
CASE WHEN r < 10 - a - 2 * e THEN 'source' WHEN 2 * e >= 10 - a THEN 'rand' ELSE 'depends' END AS region
FROM (SELECT 0 AS a UNION ALL SELECT 3 UNION ALL SELECT 5 UNION ALL SELECT 10) x
CROSS JOIN (SELECT 0 AS e UNION ALL SELECT 1 UNION ALL SELECT 3) y CROSS JOIN (SELECT 0 AS r UNION ALL SELECT 2 UNION ALL SELECT 4 UNION ALL SELECT 6 UNION ALL SELECT 8 UNION ALL SELECT 10) z"""

#: Edges a second. From disk and by lookups: what the published times say of their device. Compared: not published; taken as 1e9.
SPEEDS = {"disk": 40_000_000, "intersect": 1_000_000_000, "hash": 2_900_000}


def runtime(io: str, lookups: str) -> str:
    """max of the I/O arm and the compute arm, in seconds, from SQL for I/O and lookups."""
    return f"""SELECT round(greatest((SELECT io FROM ({io}) q) / CAST({SPEEDS['disk']} AS DOUBLE),
(SELECT sum(od * (od - 1) / 2 + od * ind) FROM {{d}}) / CAST({SPEEDS['intersect']} AS DOUBLE) + (SELECT lookups FROM ({lookups}) q) / CAST({SPEEDS['hash']} AS DOUBLE)), 6) AS seconds"""
