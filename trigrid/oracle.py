"""The same tables in DuckDB's SQL: edges, ids, arcs, positions, degrees, bounds and triangles as common table expressions."""

from __future__ import annotations

import math
import re

from .sources.graphs import GRAPHS


def _bounds(weights: str, total: str, colors: int, group: str = "", out: str = "k") -> str:
    by = f"PARTITION BY {group} " if group else ""
    g = f"{group}, " if group else ""
    return f"""SELECT {g}row_number() OVER ({by}ORDER BY c) AS {out}, CAST(coalesce(lag(last) OVER ({by}ORDER BY c) + 1, 1) AS BIGINT) AS lo_id,
CAST(CASE WHEN lead(last) OVER ({by}ORDER BY c) IS NULL THEN 4611686018427387903 ELSE last + 1 END AS BIGINT) AS hi_id, load FROM (
SELECT {g}c, max(id) AS last, CAST(sum(w) AS BIGINT) AS load FROM (SELECT {g}id, w, least({colors}, 1 + (coalesce(sum(w) OVER ({by}ORDER BY id
ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * {colors}) // ({total})) AS c FROM ({weights})) GROUP BY {g}c)"""


def tables(g: str, p: int = 16, c1: int | None = None, edges: str | None = None) -> dict[str, str]:
    c1 = c1 or max(1, math.isqrt(p))
    into, out = "SELECT lo AS id, count(*) AS w FROM a GROUP BY lo", "SELECT hi AS id, count(*) AS w FROM a GROUP BY hi"
    m = "SELECT count(*) FROM a"
    secondary = _bounds(
        "SELECT s.k, hi AS id, count(*) AS w FROM (SELECT a.*, b.k FROM a JOIN b1 b ON lo >= b.lo_id AND lo < b.hi_id) s GROUP BY s.k, hi",
        "sum(w) OVER (PARTITION BY k)", 0, "k", "j",
    )
    secondary = secondary.replace("least(0,", f"least(-(-{p} // (SELECT count(*) FROM b1)),").replace("* 0)", f"* (({p} + (SELECT count(*) FROM b1) - 1) // (SELECT count(*) FROM b1)))")
    secondary = secondary.replace(f"-(-{p} // (SELECT count(*) FROM b1))", f"(({p} + (SELECT count(*) FROM b1) - 1) // (SELECT count(*) FROM b1))")
    return {
        "e": edges or GRAPHS[g][1],
        "nodes": "SELECT key, row_number() OVER (ORDER BY count(*) DESC, key) AS id, count(*) AS deg FROM (SELECT a AS key FROM e UNION ALL SELECT b FROM e) GROUP BY key",
        "a": "SELECT greatest(x.id, y.id) AS hi, least(x.id, y.id) AS lo FROM e JOIN nodes x ON e.a = x.key JOIN nodes y ON e.b = y.key",
        "ap": "SELECT hi, lo, row_number() OVER (PARTITION BY hi ORDER BY lo) AS pos, count(*) OVER (PARTITION BY hi) AS od FROM a",
        "d": f"SELECT id, coalesce(x.w, 0) AS od, coalesce(y.w, 0) AS ind FROM ({out}) x FULL JOIN ({into}) y USING (id)",
        "t": "SELECT x.hi, x.lo AS mid, y.lo FROM a x JOIN a y ON x.lo = y.hi JOIN a z ON z.hi = x.hi AND z.lo = y.lo",
        "bo": _bounds(out, m, p),
        "bi": _bounds(into, m, p),
        "b1": _bounds(into, m, c1),
        "b2": secondary,
    }


NEEDS = {"e": [], "nodes": ["e"], "a": ["e", "nodes"], "ap": ["a"], "d": ["a"], "t": ["a"], "bo": ["a"], "bi": ["a"], "b1": ["a"], "b2": ["a", "b1"]}


def sql(text: str, g: str = "co_customer", p: int = 16, c1: int | None = None, edges: str | None = None) -> str:
    """``text`` with names in braces made DuckDB's, and the tables it needs in front."""
    all_, names = tables(g, p, c1, edges), list(dict.fromkeys(re.findall(r"\{(\w+)\}", text)))
    need: list[str] = []

    def add(x: str) -> None:
        for y in NEEDS[x]:
            add(y)
        if x not in need:
            need.append(x)

    for x in names:
        add(x)
    for x in names:
        text = text.replace("{" + x + "}", x)
    head = ", ".join(f"{x} AS MATERIALIZED ({all_[x]})" for x in need)
    if text.lstrip().upper().startswith("WITH "):
        return f"WITH {head}, {text.lstrip()[5:]}" if head else text
    return f"WITH {head} {text}" if head else text
