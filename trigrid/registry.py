"""All queries of the triangle engine by name, with their SQL in DuckDB."""

from __future__ import annotations

import math
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StringType, StructField, StructType

from . import oracle
from .operators import consumers, groups, orient, partition, ranges, search
from .plans import models, tuning
from .sources import graphs

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}
P = 16
MAIN = "co_customer"
SMALL = ("co_customer", "co_supply", "href_web", "label_cliques")
_known: dict[tuple, orient.Graph] = {}


def graph(spark: SparkSession, sf_dir: str, name: str = MAIN) -> orient.Graph:
    """A table graph, built once in a session: its ids are written and must not change."""
    key = (spark.sparkContext.applicationId, sf_dir, name)
    if key not in _known:
        pairs = lambda: graphs.GRAPHS[name][0](spark, sf_dir)
        _known[key] = groups.graph(*graphs.MEMBERS[name](spark, sf_dir), pairs) if name in graphs.MEMBERS else orient.Graph(pairs())
    return _known[key]


def add(name: str, query: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = query
    if sql:
        ORACLES[name] = sql


def spark_tables(g: orient.Graph, names: list[str], p: int, c1: int | str | None) -> dict[str, DataFrame]:
    grid = partition.grid_bounds(g, p, c1 or "sqrt") if {"b1", "b2"} & set(names) else None
    made = {
        "e": lambda: g.edges, "nodes": lambda: g.nodes, "a": lambda: g.arcs, "ap": lambda: g.placed, "d": lambda: g.degrees, "t": lambda: search.list_e1(g),
        "bo": lambda: ranges.by_out(g, p), "bi": lambda: ranges.by_in(g, p), "b1": lambda: grid[0], "b2": lambda: grid[1],
    }
    return {x: made[x]() for x in names}


def both(name: str, text: str, g: str = MAIN, p: int = P, c1: int | None = None) -> None:
    """A query that is one SQL text over the engine's tables in Spark, and over the oracle's in DuckDB."""
    import re

    names = list(dict.fromkeys(re.findall(r"\{(\w+)\}", text)))
    add(name, lambda s, d: s.sql(text, **spark_tables(graph(s, d, g), names, p, c1)), oracle.sql(text, g, p, c1))


DIGEST = "SELECT hi, count(*) AS triangles, CAST(sum(mid) AS BIGINT) AS mids, CAST(sum(lo) AS BIGINT) AS lows, CAST(sum(mid * lo) AS BIGINT) AS products FROM {t} GROUP BY hi"
DIGESTS = {g: oracle.sql(DIGEST, g) for g in graphs.GRAPHS}

# -- graphs ------------------------------------------------------------------------------------------------------

for _g in graphs.GRAPHS:
    add(f"edges_{_g}", lambda s, d, g=_g: graph(s, d, g).edges, oracle.sql("SELECT a, b FROM {e}", _g))
    add(f"degrees_{_g}", lambda s, d, g=_g: orient.degrees(graph(s, d, g).edges), oracle.sql("SELECT key, deg FROM {nodes}", _g))
    add(f"relabel_{_g}", lambda s, d, g=_g: graph(s, d, g).nodes.select("key", "deg", "id"), oracle.sql("SELECT key, deg, id FROM {nodes}", _g))
    add(f"arcs_{_g}", lambda s, d, g=_g: graph(s, d, g).arcs, oracle.sql("SELECT hi, lo FROM {a}", _g))
    add(f"inout_{_g}", lambda s, d, g=_g: graph(s, d, g).degrees, oracle.sql("SELECT id, CAST(od AS BIGINT) AS od, CAST(ind AS BIGINT) AS ind FROM {d}", _g))
    add(f"adjacency_{_g}", lambda s, d, g=_g: graph(s, d, g).adj.select("hi", F.concat_ws(",", F.transform("nbrs", lambda x: x.cast("string"))).alias("nbrs")), oracle.sql("SELECT hi, string_agg(CAST(lo AS VARCHAR), ',' ORDER BY lo) AS nbrs FROM {a} GROUP BY hi", _g))
    _profile = """SELECT (SELECT count(*) FROM {nodes}) AS n, (SELECT count(*) FROM {a}) AS m, 4 * (SELECT count(*) FROM {a}) AS bytes,
    CAST(2 * (SELECT count(*) FROM {a}) // (SELECT count(*) FROM {nodes}) AS BIGINT) AS mean_degree, CAST(max(od) AS BIGINT) AS max_od, CAST(max(ind) AS BIGINT) AS max_ind, (SELECT count(*) FROM {t}) AS triangles FROM {d}"""
    add(f"profile_{_g}", lambda s, d, g=_g: orient.profile(graph(s, d, g)), oracle.sql(_profile, _g))
for _o, _by in (("asc", "count(*), key"), ("key", "key")):
    _sql = oracle.sql(f"SELECT key, row_number() OVER (ORDER BY {_by}) AS id FROM (SELECT a AS key FROM {{e}} UNION ALL SELECT b FROM {{e}}) GROUP BY key")
    add(f"relabel_order_{_o}", lambda s, d, o=_o: orient.relabel(graph(s, d).edges, o).select("key", "id"), _sql)
    _rho = oracle.sql(f"""SELECT CAST(sum(od * (od - 1) // 2) AS BIGINT) AS local FROM (SELECT greatest(x.id, y.id) AS hi, count(*) AS od FROM {{e}} JOIN w x ON a = x.key JOIN w y ON b = y.key GROUP BY 1)""")
    _rho = _rho.replace("SELECT CAST(sum", f", w AS (SELECT key, row_number() OVER (ORDER BY {_by}) AS id FROM (SELECT a AS key FROM e UNION ALL SELECT b FROM e) GROUP BY key) SELECT CAST(sum", 1)
    add(f"rho_order_{_o}", lambda s, d, o=_o: search.rho(_Ordered(graph(s, d), o)).select("local"), _rho)


class _Ordered:
    """A graph's edges under another node order."""

    def __init__(self, g: orient.Graph, order: str) -> None:
        self.spark, self.edges = g.spark, g.edges
        self.arcs = orient.orient(g.edges, orient.relabel(g.edges, order))
        self.degrees = orient.in_out(self.arcs)


add("relabel_order_hash", lambda s, d: _permutation(graph(s, d)), oracle.sql("SELECT count(*) AS nodes, CAST(1 AS BIGINT) AS least, count(*) AS most, count(*) AS ids FROM {nodes}"))


def _permutation(g: orient.Graph) -> DataFrame:
    """Ids in the order of a hash: a permutation of 1..n."""
    ids = orient.relabel(g.edges, "hash")
    return ids.agg(F.count(F.lit(1)).alias("nodes"), F.min("id").alias("least"), F.max("id").alias("most"), F.count_distinct("id").alias("ids"))


# -- search ------------------------------------------------------------------------------------------------------

for _k in search.SEARCHES:
    for _g in SMALL:
        add(f"tri_{_k}_{_g}", lambda s, d, k=_k, g=_g: search.sums(graph(s, d, g), k), DIGESTS[_g])
for _g in SMALL:
    add(f"rho_{_g}", lambda s, d, g=_g: search.rho(graph(s, d, g)), oracle.sql("SELECT CAST(sum(od * (od - 1) // 2) AS BIGINT) AS local, CAST(sum(od * ind) AS BIGINT) AS remote, CAST(sum(od * (od - 1) // 2 + od * ind) AS BIGINT) AS rho FROM {d}", _g))
add("tri_bruteforce", lambda s, d: search.count_bruteforce(graph(s, d, "href_web").edges), oracle.sql("SELECT count(*) AS triangles FROM {t}", "href_web"))
add("triangles", lambda s, d: partition.seq_grid(graph(s, d), p=P).triangles(), oracle.sql("SELECT hi, mid, lo FROM {t}"))

# -- partitioned listing -----------------------------------------------------------------------------------------

PLANS: dict[str, Callable] = {
    "rand_grid": lambda g: partition.rand_grid(g, p=P), "dest_range": lambda g: partition.dest_range(g, p=P), "source_range": lambda g: partition.source_range(g, p=P),
    **{f"range1d_{r}_{e}": (lambda g, r=r, e=e: partition.range1d(g, r, e, p=P)) for r in ("ml", "hl", "hm") for e in ("dest", "source")},
    **{f"seq_grid_c{c}": (lambda g, c=c: partition.seq_grid(g, p=P, c1=c)) for c in (1, 2, 4, 8, 16)},
    "seq_grid_unpruned": lambda g: partition.seq_grid(g, p=P, prune_locals=False), "seq_grid_shipped": lambda g: partition.seq_grid(g, p=P, reuse_resident=False),
}
for _k, _f in PLANS.items():
    add(f"{_k}_tri", lambda s, d, f=_f: consumers.digest(f(graph(s, d)).triangles()), DIGESTS[MAIN])
for _k in ("join", "cell", "lists"):
    add(f"seq_grid_tri_{_k}", lambda s, d, k=_k: consumers.digest(partition.seq_grid(graph(s, d), p=P).triangles(k)), DIGESTS[MAIN])
add("rand_grid_hashed_tri", lambda s, d: consumers.digest(partition.rand_grid(graph(s, d), p=P, color=partition.hashed_color(5)).triangles()), DIGESTS[MAIN])
add("rand_grid_chunked_tri", lambda s, d: consumers.digest(partition.rand_grid_chunked(graph(s, d), P)), DIGESTS[MAIN])
add("rand_grid_heavy_tri", lambda s, d: consumers.digest(partition.rand_grid_heavy(graph(s, d), max(1, graph(s, d).m // 64))), DIGESTS[MAIN])
add("rand_grid_heavy_hub_tri", lambda s, d: consumers.digest(partition.rand_grid_heavy(graph(s, d, "hub_star"), 8)), DIGESTS["hub_star"])
add("color_directed_tri", lambda s, d: consumers.digest(partition.color_directed(graph(s, d), max(1, graph(s, d).m // P))[0]), DIGESTS[MAIN])
add("chunk_scan_tri", lambda s, d: consumers.digest(partition.chunk_scan(graph(s, d), P)), DIGESTS[MAIN])


def cover_sql(kind: str, p: int) -> str:
    """The load of each pair (h, w) under a preset cover, as DuckDB's SQL; n is the number of nodes."""
    c = partition.side(p)
    n = "(SELECT max(hi) FROM a)"
    ranged = lambda x, k: " + ".join(f"CAST({x} >= 1 + {i} * {n} // {k} AS BIGINT)" for i in range(k))
    return {
        "grid": lambda h, w: f"(({ranged(h, c)}) * 1000 + {ranged(w, c)})",
        "random": lambda h, w: f"({partition.color_sql(h, c)} * 1000 + {partition.color_sql(w, c)})",
        "onecol": lambda h, w: f"({ranged(h, p)})",
        "onerow": lambda h, w: f"({ranged(w, p)})",
        "custom": lambda h, w: f"(({h} * 7 + {w} * 3) % {p})",
    }[kind]


def companion_sql(kind: str, p: int) -> str:
    """Companion lists of a cover by all pairs of each list: a hit and its locals in a load, less what is resident there."""
    ell = cover_sql(kind, p)
    pairs = f"""SELECT {ell('x.lo', 'y.lo')} AS ell, x.hi AS h, x.lo AS v, {ell('x.hi', 'x.lo')} AS hit_in, {ell('x.hi', 'y.lo')} AS low_in
FROM {{a}} x JOIN {{a}} y ON x.hi = y.hi AND y.lo < x.lo"""
    lists = f"SELECT ell, h, v, max(CAST(hit_in <> ell AS BIGINT)) + sum(CAST(low_in <> ell AS BIGINT)) AS edges FROM ({pairs}) GROUP BY ell, h, v"
    return f"SELECT CAST(ell AS BIGINT) AS ell, count(*) AS lists, CAST(sum(edges) AS BIGINT) AS edges FROM ({lists}) GROUP BY ell"


def cover_balance_sql(kind: str, p: int) -> str:
    loads = f"SELECT {cover_sql(kind, p)('hi', 'lo')} AS ell, count(*) AS load FROM {{a}} GROUP BY 1"
    return f"""SELECT count(*) AS colors, min(load) AS least, max(load) AS most, CAST(sum(load) AS BIGINT) AS total,
CAST(max(load) * count(*) * 1000 // sum(load) AS BIGINT) AS skew_per_mille FROM ({loads})"""


for _k in ("grid", "random", "onecol", "onerow", "custom"):
    add(f"any_partition_{_k}_tri", lambda s, d, k=_k: consumers.digest(partition.covers(graph(s, d), P)[k].triangles()), DIGESTS[MAIN])
    add(f"admissible_{_k}", lambda s, d, k=_k: partition.covers(graph(s, d), P)[k].admissible(), oracle.sql(cover_balance_sql(_k, P)))
    add(
        f"companion_any_{_k}",
        lambda s, d, k=_k: partition.covers(graph(s, d), P)[k].companion().groupBy("ell").agg(F.count(F.lit(1)).alias("lists"), F.sum("edges").alias("edges")),
        oracle.sql(companion_sql(_k, P)),
    )
add("source_first_tri", lambda s, d: consumers.digest(partition.source_first_grid(graph(s, d), P).triangles()), DIGESTS[MAIN])
for _k in ("lists", "join"):
    add(f"source_range_tri_{_k}", lambda s, d, k=_k: consumers.digest(partition.source_range(graph(s, d), p=P).triangles(k)), DIGESTS[MAIN])
for _k in ("auto-io", "auto-time"):
    add(f"seq_grid_{_k.replace('-', '_')}_tri", lambda s, d, k=_k: consumers.digest(partition.seq_grid(graph(s, d), p=P, c1=k).triangles()), DIGESTS[MAIN])
_chunks = "SELECT ell, count(*) AS triangles FROM (SELECT hi, lo, (row_number() OVER (ORDER BY hi, lo) - 1) // ((SELECT count(*) + 15 FROM {a}) // 16) AS ell FROM {a}) c JOIN {t} t ON t.mid = c.hi AND t.lo = c.lo GROUP BY ell"
add("chunk_scan_loads", lambda s, d: partition.chunk_scan(graph(s, d), P).groupBy("ell").agg(F.count(F.lit(1)).alias("triangles")), oracle.sql(_chunks))

# -- plans -------------------------------------------------------------------------------------------------------

_B = "SELECT CAST(k AS BIGINT) AS k, lo_id, hi_id, load FROM "
_bounds = lambda df: df.select(F.col("k").cast("long").alias("k"), "lo_id", "hi_id", "load")
add("bounds_dest", lambda s, d: _bounds(ranges.by_in(graph(s, d), P)), oracle.sql(_B + "{bi}"))
add("bounds_source", lambda s, d: _bounds(ranges.by_out(graph(s, d), P)), oracle.sql(_B + "{bo}"))
_BAL = "SELECT count(*) AS colors, min(load) AS least, max(load) AS most, CAST(sum(load) AS BIGINT) AS total, CAST(max(load) * count(*) * 1000 // sum(load) AS BIGINT) AS skew_per_mille FROM "
add("balance_dest", lambda s, d: ranges.balance(ranges.by_in(graph(s, d), P)), oracle.sql(_BAL + "{bi}"))
add("balance_source", lambda s, d: ranges.balance(ranges.by_out(graph(s, d), P)), oracle.sql(_BAL + "{bo}"))
for _c in (2, 4, 8):
    add(f"bounds_grid_c{_c}", lambda s, d, c=_c: partition.grid_bounds(graph(s, d), P, c)[1].selectExpr("CAST(k AS BIGINT) AS k", "CAST(j AS BIGINT) AS j", "lo_id", "hi_id", "load"), oracle.sql("SELECT k, j, lo_id, hi_id, load FROM {b2}", c1=_c))
    add(f"balance_grid_c{_c}", lambda s, d, c=_c: ranges.balance(partition.grid_bounds(graph(s, d), P, c)[1]), oracle.sql(_BAL + "{b2}", c1=_c))
add("remote_source", lambda s, d: partition.source_range(graph(s, d), p=P).loads(), oracle.sql("SELECT CAST(b.k AS BIGINT) AS ell, count(*) AS load FROM {a} a JOIN {bo} b ON hi >= lo_id AND hi < hi_id GROUP BY b.k"))
add("remote_dest", lambda s, d: partition.dest_range(graph(s, d), p=P).loads(), oracle.sql("SELECT CAST(b.k AS BIGINT) AS ell, count(*) AS load FROM {a} a JOIN {bi} b ON lo >= lo_id AND lo < hi_id GROUP BY b.k"))
add("remote_grid", lambda s, d: partition.seq_grid(graph(s, d), p=P).loads(), oracle.sql("SELECT CAST(k * 1000000 + j AS BIGINT) AS ell, load FROM {b2}"))
_comp = "SELECT CAST(c AS BIGINT) AS ell, count(*) AS lists, CAST(sum(n) AS BIGINT) AS edges FROM ({}) WHERE n > 0 GROUP BY c"
_per_load = lambda p: p.companion().groupBy("ell").agg(F.count(F.lit(1)).alias("lists"), F.sum("edges").alias("edges"))
add("companion_dest", lambda s, d: _per_load(partition.dest_range(graph(s, d), p=P)), oracle.sql(_comp.format(f"SELECT hi, c, max(od) - max(pos) AS n FROM ({models.colored('{ap}', 'lo', '{bi}')}) GROUP BY hi, c")))
add("companion_source", lambda s, d: _per_load(partition.source_range(graph(s, d), p=P)), oracle.sql(_comp.format(f"SELECT x.hi, x.c, CASE WHEN b.k <> x.c AND x.n >= 2 THEN x.n ELSE 0 END AS n FROM (SELECT hi, c, max(pos) AS n FROM ({models.colored('{ap}', 'lo', '{bo}')}) GROUP BY hi, c) x JOIN {{bo}} b ON x.hi >= b.lo_id AND x.hi < b.hi_id")))
add("companion_grid", lambda s, d: _per_load(partition.seq_grid(graph(s, d), p=P)), oracle.sql(models.IO_GRID_MEASURED.replace("SELECT CAST(count(*) AS BIGINT) AS io FROM sent", "SELECT CAST(k * 1000000 + j AS BIGINT) AS ell, count(DISTINCT hi) AS lists, count(*) AS edges FROM sent GROUP BY k, j")))
add("grid_c1_one_is_source", lambda s, d: _difference(partition.seq_grid(graph(s, d), p=P, c1="one"), partition.range1d(graph(s, d), "ml", "source", p=P)), "SELECT CAST(0 AS BIGINT) AS differences")
add("grid_c1_all_is_dest", lambda s, d: _difference(partition.seq_grid(graph(s, d), p=P, c1="all"), partition.range1d(graph(s, d), "ml", "dest", p=P)), "SELECT CAST(0 AS BIGINT) AS differences")


def _difference(x: partition.Plan, y: partition.Plan) -> DataFrame:
    """Shipped arcs of one plan and not of the other; a grid's load (k, j) stands for the range that varies."""
    one = "k" if x.facts["c1"] > 1 else "j"
    ell = F.expr(f"ell DIV {partition.WIDE}") if one == "k" else F.expr(f"ell % {partition.WIDE}")
    a, b = x.shipped.select(ell.cast("long").alias("ell"), "hi", "lo"), y.shipped
    return a.exceptAll(b).unionByName(b.exceptAll(a)).agg(F.count(F.lit(1)).alias("differences"))


# -- measures ----------------------------------------------------------------------------------------------------


METHODS = ("rand_grid", "source_range", "dest_range", "seq_grid")


def rand_sql(p: int) -> str:
    """I/O and lookups of the random grid by listing the loads of each arc."""
    c, wide = partition.side(p), partition.WIDE
    colored = f"SELECT hi, lo, {partition.color_sql('hi', c)} AS i, {partition.color_sql('lo', c)} AS a FROM {{a}}"
    cells = f"SELECT hi, lo, i, a, a * {wide} + r AS ell FROM col, range({c}) x(r) UNION SELECT hi, lo, i, a, r * {wide} + a FROM col, range({c}) x(r)"
    return f"""SELECT CAST(count(*) FILTER (WHERE ell <> i * {wide} + a) AS BIGINT) AS io_companion,
CAST(count(*) FILTER (WHERE ell // {wide} = a) AS BIGINT) AS lookups FROM (WITH col AS ({colored}) {cells})"""


def candidates(p: int) -> list[int]:
    return sorted({1, max(1, math.isqrt(p)), p})


def grid_sql(g: str, p: int, c1: int | str | None) -> str:
    """The grid's I/O and lookups at c1 primary colours, or the least I/O of one, the root and all of them."""
    if c1 == "auto-io":
        each = " UNION ALL ".join(f"SELECT *, {c} AS c1 FROM ({grid_sql(g, p, c)})" for c in candidates(p))
        return f"SELECT io_companion, lookups FROM (SELECT *, row_number() OVER (ORDER BY io_companion, c1) AS r FROM ({each})) WHERE r = 1"
    return oracle.sql(f"SELECT (SELECT io FROM ({models.IO_GRID_MEASURED})) AS io_companion, (SELECT lookups FROM ({models.LOOKUPS_GRID})) AS lookups", g, p, c1)


def cost_sql(g: str, p: int, methods: tuple[str, ...] = METHODS, c1: int | str | None = None) -> str:
    """Each method's I/O and lookups; the grid's by itself, as its bounds go by c1."""
    one = {
        "rand_grid": rand_sql(p),
        "source_range": f"SELECT (SELECT io FROM ({models.IO_SOURCE})) AS io_companion, (SELECT lookups FROM ({models.LOOKUPS_SOURCE})) AS lookups",
        "dest_range": f"SELECT (SELECT io FROM ({models.IO_DEST})) AS io_companion, (SELECT lookups FROM ({models.LOOKUPS_DEST})) AS lookups",
    }
    parts = [f"SELECT '{x}' AS method, * FROM ({grid_sql(g, p, c1) if x == 'seq_grid' else oracle.sql(one[x], g, p)})" for x in methods]
    return " UNION ALL ".join(parts)


def cost(s: SparkSession, d: str, g: str, p: int, methods: tuple[str, ...] = METHODS, c1: int | str | None = None) -> DataFrame:
    out = None
    for x in methods:
        if x == "seq_grid" and c1 == "auto-io":
            found = partition.best_c1(graph(s, d, g), p)[1]
            row = s.createDataFrame([("seq_grid", found["io"], found["lookups"])], "method string, io_companion long, lookups long")
        else:
            plan = partition.seq_grid(graph(s, d, g), p=p, c1=c1 or "sqrt") if x == "seq_grid" else getattr(partition, x)(graph(s, d, g), p=p)
            row = plan.cost().select("method", "io_companion", "lookups")
        out = row if out is None else out.unionByName(row)
    return out


for _k in METHODS:
    add(f"cost_{_k}", lambda s, d, k=_k: cost(s, d, MAIN, P, (k,)), cost_sql(MAIN, P, (_k,)))
add("cost_seq_grid_auto_io", lambda s, d: cost(s, d, MAIN, P, ("seq_grid",), "auto-io"), cost_sql(MAIN, P, ("seq_grid",), "auto-io"))
_HL = f"""SELECT CAST(sum(coalesce(i.n, 0)) AS BIGINT) AS io_companion FROM (SELECT DISTINCT hi, c FROM ({models.colored('{a}', 'lo', '{bi}')})) x
JOIN {{bi}} b ON x.hi >= b.lo_id AND x.hi < b.hi_id LEFT JOIN (SELECT lo, count(*) AS n FROM {{a}} GROUP BY lo) i ON i.lo = x.hi WHERE b.k <> x.c"""
add("cost_range1d_hl_dest", lambda s, d: partition.range1d(graph(s, d), "hl", "dest", p=P).cost().select("io_companion"), oracle.sql(_HL))
_C, _M = partition.side(P), "((SELECT count(*) FROM {a}) + 15) // 16"
_CHUNKED = f"""WITH s AS (SELECT {partition.color_sql('hi', _C)} AS x, {partition.color_sql('lo', _C)} AS y, count(*) AS n FROM {{a}} GROUP BY 1, 2)
SELECT CAST(sum(far.n + ((far.n + {_M} - 1) // ({_M})) * (hit.n + l.n)) AS BIGINT) AS io_total
FROM s hit, s far, s l WHERE hit.y = far.x AND l.x = hit.x AND l.y = far.y"""
add("cost_rand_grid_chunked", lambda s, d: partition.chunked_cost(graph(s, d), P), oracle.sql(_CHUNKED))


def directed_sql(p: int) -> str:
    """Each edge is in as many cells of three sorted colours as there are colours, c = ceil(sqrt(5 m / memory))."""
    m = "(SELECT count(*) FROM {a})"
    c = f"greatest(1, CAST(floor(sqrt(greatest(0, 5 * {m} // greatest(1, {m} // {p}) - 1))) AS BIGINT) + 1)"
    return f"SELECT CAST({m} * {c} AS BIGINT) AS io_total"


add("cost_color_directed", lambda s, d: partition.directed_cost(graph(s, d), max(1, graph(s, d).m // P)), oracle.sql(directed_sql(P)))
both("io_model_9", models.IO_DEST)
both("io_model_10", models.IO_SOURCE)
both("io_model_41", models.IO_GRID)
# The same values in DuckDB by the number of colours left and right of each position of each list.
add("io_model_9_positions", QUERIES["io_model_9"], oracle.sql(models.positions("dest")))
add("io_model_10_positions", QUERIES["io_model_10"], oracle.sql(models.positions("source")))
add("io_model_11_positions", QUERIES["io_model_10"], oracle.sql(models.positions("source", "indicator")))
add("io_model_12_positions", QUERIES["io_model_10"], oracle.sql(models.positions("source", "split")))
add("io_model_41_positions", QUERIES["io_model_41"], oracle.sql(models.positions("grid")))
both("lookups_model_13", models.LOOKUPS_DEST)
both("lookups_model_14", models.LOOKUPS_SOURCE)
both("lookups_model_42", models.LOOKUPS_GRID)
add("lookups_42_measured", lambda s, d: partition.seq_grid(graph(s, d), p=P).cost().select("lookups"), ORACLES["lookups_model_42"])
add("lookups_13_measured", lambda s, d: partition.dest_range(graph(s, d), p=P).cost().select("lookups"), ORACLES["lookups_model_13"])
add("lookups_14_measured", lambda s, d: partition.source_range(graph(s, d), p=P).cost().select("lookups"), ORACLES["lookups_model_14"])
both("io_rand", models.io_rand(P))
both("colors_per_list", models.COLORS_PER_LIST)
both("color_runs", models.COLOR_RUNS, g="href_web")
both("bound_expected", models.BOUND_EXPECTED)
both("bound_det", models.BOUND_DET)
both("bound_prior", models.BOUND_PRIOR.replace("{p}", str(P)))
both("bound_grid", models.bound_grid(4, 4))
both("xi_curve", models.xi_curve(P))
both("g_curve", models.g_curve(P))
both("c_rule", models.c_rule(P))
both("c_safety", models.c_safety(P))
both("digest_co_customer", models.DIGEST)
both("digest_hub_star", models.DIGEST, g="hub_star")
both("second_moment", models.SECOND_MOMENT)
both("min_memory", models.MIN_MEMORY)
both("rates_chart", models.RATES)
both("runtime_model_source", models.runtime(models.IO_SOURCE, models.LOOKUPS_SOURCE))
both("runtime_model_grid", models.runtime(models.IO_GRID, models.LOOKUPS_GRID))
_PRIOR = models.BOUND_PRIOR.replace("{p}", str(P))
ACCURACY = f"""SELECT m.io AS measured, e.bound AS expected, t.bound AS det, q.bound AS prior, round(e.bound / m.io, 4) AS expected_by_measured
FROM ({models.IO_SOURCE}) m CROSS JOIN ({models.BOUND_EXPECTED}) e CROSS JOIN ({models.BOUND_DET}) t CROSS JOIN ({_PRIOR}) q"""
both("model_accuracy", ACCURACY)


def _disk(g: orient.Graph, p: int) -> DataFrame:
    """Edges and bytes on disk: a partitioned graph, and with companions where a method writes them."""
    out = None
    for make in (partition.rand_grid, partition.source_range, partition.dest_range, partition.seq_grid):
        plan = make(g, p=p)
        held = F.lit(0) if plan.name == "rand_grid" else F.col("io_companion")
        row = plan.cost(store=False).select("method", (held + g.m).cast("long").alias("edges"), (4 * (held + g.m)).cast("long").alias("bytes"))
        out = row if out is None else out.unionByName(row)
    return out


def _disk_sql(p: int) -> str:
    held = f"SELECT method, (CASE WHEN method = 'rand_grid' THEN 0 ELSE io_companion END) + ({oracle.sql('SELECT count(*) FROM {a}')}) AS edges FROM ({cost_sql(MAIN, p)})"
    return f"SELECT method, CAST(edges AS BIGINT) AS edges, CAST(4 * edges AS BIGINT) AS bytes FROM ({held})"


add("disk_edges", lambda s, d: _disk(graph(s, d), P), _disk_sql(P))


def _phases_io(g: orient.Graph, p: int) -> DataFrame:
    """Edges read and written while loads are made, while they are searched, and in all. The random grid writes no companions."""
    out = None
    for make in (partition.rand_grid, partition.source_range, partition.dest_range, partition.seq_grid):
        plan = make(g, p=p)
        wrote = F.lit(0) if plan.name == "rand_grid" else F.col("io_companion")
        pre, run = (2 * F.lit(g.m) + wrote).cast("long"), F.col("io_total").cast("long")
        row = plan.cost(store=False).select("method", pre.alias("preprocessing"), run.alias("run"), (pre + run).alias("total"))
        out = row if out is None else out.unionByName(row)
    return out


def _phases_sql(p: int) -> str:
    m = f"({oracle.sql('SELECT count(*) FROM {a}')})"
    parts = f"SELECT method, 2 * {m} + (CASE WHEN method = 'rand_grid' THEN 0 ELSE io_companion END) AS pre, io_companion + {m} AS run FROM ({cost_sql(MAIN, p)})"
    return f"SELECT method, CAST(pre AS BIGINT) AS preprocessing, CAST(run AS BIGINT) AS run, CAST(pre + run AS BIGINT) AS total FROM ({parts})"


add("phases_io", lambda s, d: _phases_io(graph(s, d), P), _phases_sql(P))


def _touches(g: orient.Graph, p: int) -> DataFrame:
    """Files opened: a random grid opens three buckets for each colour triple (a bucket that serves twice once), a sequential method a resident and a
    companion file for each load that has them."""
    c = partition.side(p)
    colored = g.arcs.select(partition.mixed_color("hi", c).alias("x"), partition.mixed_color("lo", c).alias("y")).distinct()
    far = colored.select(F.col("x").alias("j"), F.col("y").alias("k"))
    hit, low = colored.select(F.col("x").alias("i"), F.col("y").alias("j")), colored.select(F.col("x").alias("i"), F.col("y").alias("k"))
    opened = F.when((F.col("i") == F.col("j")) & (F.col("j") == F.col("k")), 1).when((F.col("i") == F.col("j")) | (F.col("j") == F.col("k")), 2).otherwise(3)
    out = hit.join(far, "j").join(low, ["i", "k"]).agg(F.sum(opened).cast("long").alias("files")).select(F.lit("rand_grid").alias("method"), "files")
    for make in (partition.source_range, partition.seq_grid):
        plan = make(g, p=p)
        out = out.unionByName(plan.made.select("ell", "own").distinct().agg(F.count(F.lit(1)).alias("files")).select(F.lit(plan.name).alias("method"), "files"))
    return out


_BUCKETS = f"SELECT DISTINCT {partition.color_sql('hi', _C)} AS x, {partition.color_sql('lo', _C)} AS y FROM {{a}}"
_TRIPLES = f"""WITH s AS ({_BUCKETS}) SELECT 'rand_grid' AS method, CAST(sum(CASE WHEN hit.x = hit.y AND far.x = far.y THEN 1
WHEN hit.x = hit.y OR far.x = far.y THEN 2 ELSE 3 END) AS BIGINT) AS files FROM s hit, s far, s l WHERE hit.y = far.x AND l.x = hit.x AND l.y = far.y"""
_SENT_SOURCE = f"SELECT x.c AS c FROM (SELECT hi, c, max(pos) AS n FROM ({models.colored('{ap}', 'lo', '{bo}')}) GROUP BY hi, c) x JOIN {{bo}} b ON x.hi >= b.lo_id AND x.hi < b.hi_id WHERE b.k <> x.c AND x.n >= 2"
_SENT_GRID = models.IO_GRID_MEASURED.replace("SELECT CAST(count(*) AS BIGINT) AS io FROM sent", "SELECT DISTINCT k, j FROM sent")
add(
    "file_touches",
    lambda s, d: _touches(graph(s, d), P),
    " UNION ALL ".join(
        (
            f"SELECT * FROM ({oracle.sql(_TRIPLES)})",
            f"SELECT * FROM ({oracle.sql(f'SELECT {chr(39)}source_range{chr(39)} AS method, (SELECT count(*) FROM {{bo}}) + (SELECT count(DISTINCT c) FROM ({_SENT_SOURCE})) AS files')})",
            f"SELECT * FROM ({oracle.sql(f'SELECT {chr(39)}seq_grid{chr(39)} AS method, (SELECT count(*) FROM {{b2}}) + (SELECT count(*) FROM ({_SENT_GRID})) AS files')})",
        )
    ),
)


def _compared(g: orient.Graph, p: int) -> DataFrame:
    """List elements compared in all loads of each method, beside those of the search in memory."""
    out = search.rho(g).select(F.lit("memory").alias("method"), "local", "remote")
    for make in (partition.rand_grid, partition.source_range, partition.dest_range, partition.seq_grid):
        plan = make(g, p=p)
        out = out.unionByName(plan.intersection().select(F.lit(plan.name).alias("method"), "local", "remote"))
    return out


_LOCAL = "SELECT CAST(sum(od * (od - 1) // 2) AS BIGINT) FROM {d}"


def _compared_sql(p: int) -> str:
    """Locals sum up to the pairs of each list; remote: for each hit in a load that has a smaller end of its list, the resident list there."""
    c = partition.side(p)
    col = f"SELECT hi, lo, {partition.color_sql('lo', c)} AS y FROM {{a}}"
    rand = f"WITH col AS ({col}) SELECT count(*) FROM {{a}} h JOIN col r ON r.hi = h.lo"
    ranged = lambda t, bounds: f"WITH col AS ({models.colored('{a}', 'lo', bounds)}) SELECT count(*) FROM {{a}} h JOIN col r ON r.hi = h.lo WHERE EXISTS (SELECT 1 FROM col l WHERE l.hi = h.hi AND l.lo < h.lo AND l.c = r.c)"
    whole = "SELECT count(*) FROM {ap} h JOIN {a} r ON r.hi = h.lo WHERE h.pos > 1"
    parts = [("memory", "SELECT CAST(sum(od * ind) AS BIGINT) FROM {d}"), ("rand_grid", rand), ("source_range", whole), ("dest_range", ranged("a", "{bi}")), ("seq_grid", ranged("a", "{b1}"))]
    return " UNION ALL ".join(f"SELECT * FROM ({oracle.sql(f'SELECT {chr(39)}{k}{chr(39)} AS method, ({_LOCAL}) AS local, CAST(({q}) AS BIGINT) AS remote', MAIN, p)})" for k, q in parts)


add("rho_partitioned", lambda s, d: _compared(graph(s, d), P), _compared_sql(P))
add("bytes_per_edge", lambda s, d: _bytes(graph(s, d)), oracle.sql(_BYTES := """SELECT CAST(sum(ceil(log2(lo - before + 1))) AS BIGINT) AS sequential_bits, CAST((SELECT sum(ceil(log2(x - coalesce(prev, 0) + 1)))
FROM (SELECT x, lag(x) OVER (PARTITION BY hi ORDER BY x) AS prev FROM (SELECT hi, """ + partition.color_sql("lo", 1 << 20) + """ + 1 AS x FROM {a}))) AS BIGINT) AS random_bits
FROM (SELECT lo, coalesce(lag(lo) OVER (PARTITION BY hi ORDER BY lo), 0) AS before FROM {a})"""))


def _useful_sql(p: int) -> str:
    """Shipped edges of three methods, and of these the ends of triangles in the load of their remote edge that are not resident there."""
    c, wide = partition.side(p), partition.WIDE
    color = lambda x: partition.color_sql(x, c)
    rand = f"""SELECT DISTINCT ell, hi, x FROM (SELECT {color('mid')} * {wide} + {color('lo')} AS ell, hi, unnest([mid, lo]) AS x FROM {{t}})
WHERE {color('hi')} * {wide} + {color('x')} <> ell"""
    source = """SELECT DISTINCT e, hi, x FROM (SELECT m.k AS e, h.k AS own, hi, unnest([mid, lo]) AS x FROM {t}
JOIN {bo} m ON mid >= m.lo_id AND mid < m.hi_id JOIN {bo} h ON hi >= h.lo_id AND hi < h.hi_id) WHERE e <> own"""
    grid = """SELECT DISTINCT k, j, hi, x FROM (SELECT l.k AS k, m.j AS j, h.j AS own, hi, unnest([mid, lo]) AS x FROM {t} JOIN {b1} l ON lo >= l.lo_id AND lo < l.hi_id
JOIN {b2} m ON m.k = l.k AND mid >= m.lo_id AND mid < m.hi_id JOIN {b2} h ON h.k = l.k AND hi >= h.lo_id AND hi < h.hi_id) q
WHERE own <> j OR (SELECT z.k FROM {b1} z WHERE x >= z.lo_id AND x < z.hi_id) <> k"""
    parts = [("rand_grid", rand), ("source_range", source), ("seq_grid", grid)]
    return " UNION ALL ".join(
        f"SELECT method, io_companion AS shipped, ({oracle.sql(f'SELECT count(*) FROM ({q})', MAIN, p)}) AS useful FROM ({cost_sql(MAIN, p, (k,))})" for k, q in parts
    )


add("redundant_edges", lambda s, d: _redundant(graph(s, d)), _useful_sql(P))
_ADVISED = cost_sql(MAIN, P, METHODS, "auto-io")
add("advise", lambda s, d: tuning.advise(graph(s, d), -(-graph(s, d).m // P)).select("method", "io_companion", "lookups"), _ADVISED)


def _chosen(s: SparkSession, d: str, g: str, p: int) -> DataFrame:
    own = graph(s, d, g)
    priced = partition.price(own, p, candidates(p))
    io = partition.best_c1(own, p)[0]
    return s.createDataFrame([(g, c, v["io"], v["lookups"], c == io) for c, v in priced.items()], "graph string, c1 int, io long, lookups long, best boolean")


def _chosen_sql(g: str, p: int) -> str:
    each = " UNION ALL ".join(f"SELECT *, {c} AS c1 FROM ({grid_sql(g, p, c)})" for c in candidates(p))
    return f"""SELECT '{g}' AS graph, CAST(c1 AS INT) AS c1, io_companion AS io, lookups, row_number() OVER (ORDER BY io_companion, c1) = 1 AS best FROM ({each})"""


add("choose_c1", lambda s, d: _chosen(s, d, MAIN, P), _chosen_sql(MAIN, P))
add("choose_c1_bipartite", lambda s, d: _chosen(s, d, "supply_bip", P), _chosen_sql("supply_bip", P))
add("choose_c1_digest", lambda s, d: tuning.bound_curve(tuning.digest(graph(s, d)), P, candidates(P)).select("c1", "bound"), oracle.sql(" UNION ALL ".join(
    f"SELECT CAST({c} AS INT) AS c1, round(sum(od * (least(od / 2.0, {c}) + least(od / 2.0, {-(-P // c) - 1}))), 4) AS bound FROM {{d}}" for c in candidates(P))))
add("calibrate", lambda s, d: s.createDataFrame([(k, float(v)) for k, v in tuning.calibrate(s, 200_000).items()], "device string, edges_per_s double"))


def _bytes(g: orient.Graph) -> DataFrame:
    """Bits an edge of sorted lists costs as gaps, under sequential and under random ids."""
    gap = lambda c: F.sum(F.ceil(F.log2(F.col(c) + 1))).cast("long")
    own = g.adj.select("hi", F.posexplode(F.transform("nbrs", lambda x, i: x - F.when(i > 0, F.get(F.col("nbrs"), i - 1)).otherwise(0))).alias("i", "gap"))
    shuffled = F.array_sort(F.transform("nbrs", lambda x: partition.mixed_color(x, 1 << 20) + 1))
    far = g.adj.select("hi", shuffled.alias("nbrs")).select(F.explode(F.transform("nbrs", lambda x, i: x - F.when(i > 0, F.get(F.col("nbrs"), i - 1)).otherwise(0))).alias("gap"))
    return own.agg(gap("gap").alias("sequential_bits")).crossJoin(F.broadcast(far.agg(gap("gap").alias("random_bits"))))


def _redundant(g: orient.Graph) -> DataFrame:
    """Shipped edges, and those that stand in a triangle of their load, for the grids."""
    out = None
    for plan in (partition.rand_grid(g, p=P), partition.source_range(g, p=P), partition.seq_grid(g, p=P)):
        home = plan.remote.select("ell", F.col("hi").alias("mid"), "lo")
        t = plan.triangles().join(home, ["mid", "lo"])
        useful = t.select("ell", "hi", F.col("mid").alias("lo")).unionByName(t.select("ell", "hi", "lo")).distinct().join(plan.shipped, ["ell", "hi", "lo"])
        row = plan.shipped.agg(F.count(F.lit(1)).alias("shipped")).crossJoin(F.broadcast(useful.agg(F.count(F.lit(1)).alias("useful")))).select(F.lit(plan.name).alias("method"), "shipped", "useful")
        out = row if out is None else out.unionByName(row)
    return out


# -- consumers ---------------------------------------------------------------------------------------------------

_tri = lambda s, d, g=MAIN: search.list_e1(graph(s, d, g))
add("tri_count", lambda s, d: consumers.consume(_tri(s, d), "count"), oracle.sql("SELECT count(*) AS triangles FROM {t}"))
add("tri_per_node", lambda s, d: consumers.consume(_tri(s, d), "per_node"), oracle.sql("SELECT id, count(*) AS triangles FROM (SELECT hi AS id FROM {t} UNION ALL SELECT mid FROM {t} UNION ALL SELECT lo FROM {t}) GROUP BY id"))
_SUPPORT = "SELECT hi, lo, count(*) AS triangles FROM (SELECT hi, mid AS lo FROM {t} UNION ALL SELECT hi, lo FROM {t} UNION ALL SELECT mid, lo FROM {t}) GROUP BY hi, lo"
add("tri_per_edge", lambda s, d: consumers.consume(_tri(s, d), "per_edge"), oracle.sql(_SUPPORT))
add("clustering_local", lambda s, d: consumers.clustering(graph(s, d), _tri(s, d)), oracle.sql("SELECT n.id, deg, coalesce(c, 0) AS triangles, deg * (deg - 1) // 2 AS pairs FROM {nodes} n LEFT JOIN (SELECT id, count(*) AS c FROM (SELECT hi AS id FROM {t} UNION ALL SELECT mid FROM {t} UNION ALL SELECT lo FROM {t}) GROUP BY id) USING (id)"))
add("transitivity", lambda s, d: consumers.transitivity(graph(s, d), _tri(s, d)), oracle.sql("SELECT c AS triangles, w AS wedges, round(3 * c / CAST(w AS DOUBLE), 6) AS transitivity FROM (SELECT (SELECT count(*) FROM {t}) AS c, (SELECT CAST(sum(deg * (deg - 1) // 2) AS BIGINT) FROM {nodes}) AS w)"))
add("ktruss_step", lambda s, d: consumers.truss_step(graph(s, d, "href_web").arcs, 4), oracle.sql(f"SELECT hi, lo FROM ({_SUPPORT}) WHERE triangles >= 2", "href_web"))


def truss_sql(k: int, rounds: int) -> str:
    """Peeling by that many rounds, written out."""
    steps = ["q0 AS MATERIALIZED (SELECT hi, lo FROM {a})"]
    for i in range(rounds):
        t = f"SELECT x.hi, x.lo AS mid, y.lo FROM q{i} x JOIN q{i} y ON x.lo = y.hi JOIN q{i} z ON z.hi = x.hi AND z.lo = y.lo"
        ends = f"SELECT hi, mid AS lo FROM t{i} UNION ALL SELECT hi, lo FROM t{i} UNION ALL SELECT mid, lo FROM t{i}"
        steps += [f"t{i} AS MATERIALIZED ({t})", f"q{i + 1} AS MATERIALIZED (SELECT hi, lo FROM ({ends}) GROUP BY hi, lo HAVING count(*) >= {k - 2})"]
    return f"WITH {', '.join(steps)} SELECT hi, lo FROM q{rounds}"


add("ktruss", lambda s, d: consumers.truss(graph(s, d, "href_web"), 4), oracle.sql(truss_sql(4, 16), "href_web"))
for _k, _c, _t, _key in (("tri_by_segment", "c_mktsegment", "customer", "c_custkey"), ("tri_by_nation", "c_nationkey", "customer", "c_custkey")):
    add(
        _k,
        lambda s, d, c=_c: consumers.consume(_tri(s, d), "per_node").join(graph(s, d).nodes, "id").join(s.read.parquet(f"{d}/customer.parquet").select(F.col("c_custkey").alias("key"), c), "key").groupBy(c).agg(F.sum("triangles").alias("corners")),
        oracle.sql(f"SELECT {_c}, CAST(sum(n) AS BIGINT) AS corners FROM (SELECT id, count(*) AS n FROM (SELECT hi AS id FROM {{t}} UNION ALL SELECT mid FROM {{t}} UNION ALL SELECT lo FROM {{t}}) GROUP BY id) JOIN {{nodes}} USING (id) JOIN {_t} ON key = {_key} GROUP BY {_c}"),
    )

# -- workloads ---------------------------------------------------------------------------------------------------


def _labelled(frames: list[tuple[str, DataFrame]], label: str = "graph") -> DataFrame:
    out = None
    for k, df in frames:
        row = df.withColumn(label, F.lit(k))
        out = row if out is None else out.unionByName(row)
    return out


def _union(parts: list[tuple[str, str]], label: str = "graph") -> str:
    return " UNION ALL ".join(f"SELECT *, '{k}' AS {label} FROM ({q})" for k, q in parts)


WORKLOAD = tuple(graphs.GRAPHS)


def _profiles(s: SparkSession, d: str, names: tuple[str, ...] = WORKLOAD) -> DataFrame:
    """Profiles of all graphs, a row each, found one graph after another: what one search shuffles needn't stay while the next runs."""
    rows = []
    for name in names:
        found = orient.profile(graph(s, d, name))
        rows.append((*found.first(), name))
    return s.createDataFrame(rows, StructType([*found.schema.fields, StructField("graph", StringType(), False)]))


add("w01_profiles", lambda s, d: _profiles(s, d), _union([(g, oracle.sql(_profile, g)) for g in WORKLOAD]))


def _io_table(s: SparkSession, d: str, p: int) -> DataFrame:
    return _labelled([(g, cost(s, d, g, p, METHODS, "auto-io").drop("lookups")) for g in WORKLOAD])


def _io_sql(p: int) -> str:
    return _union([(g, f"SELECT method, io_companion FROM ({cost_sql(g, p, METHODS, 'auto-io')})") for g in WORKLOAD])


#: Of a graph's rows: the grid's I/O, the better rival's (random colours, ranges of sources), and whether the grid is as good as both. Ranges of
#: destinations are no rival: where a hub swallows ranges, they leave fewer and larger loads than memory holds.
_VERDICT = """SELECT graph, max(CASE WHEN method = 'seq_grid' THEN io_companion END) AS grid,
min(CASE WHEN method IN ('rand_grid', 'source_range') THEN io_companion END) AS rival,
max(CASE WHEN method = 'seq_grid' THEN io_companion END) <= min(CASE WHEN method IN ('rand_grid', 'source_range') THEN io_companion END) AS never_worse
FROM {t} GROUP BY graph"""


def _lookups_table(s: SparkSession, d: str, p: int) -> DataFrame:
    pairs = _labelled([(g, cost(s, d, g, p, ("rand_grid", "seq_grid"), "auto-io").drop("io_companion")) for g in WORKLOAD])
    pick = lambda m: F.max(F.when(F.col("method") == m, F.col("lookups")))
    wide = pairs.groupBy("graph").agg(pick("rand_grid").alias("rand_grid"), pick("seq_grid").alias("seq_grid"))
    return wide.withColumn("ratio", F.round(F.col("rand_grid") / F.col("seq_grid"), 4))


def _lookups_sql(p: int) -> str:
    pairs = _union([(g, f"SELECT method, lookups FROM ({cost_sql(g, p, ('rand_grid', 'seq_grid'), 'auto-io')})") for g in WORKLOAD])
    pick = lambda m: f"max(CASE WHEN method = '{m}' THEN lookups END)"
    return f"SELECT *, round(rand_grid / CAST(seq_grid AS DOUBLE), 4) AS ratio FROM (SELECT graph, {pick('rand_grid')} AS rand_grid, {pick('seq_grid')} AS seq_grid FROM ({pairs}) GROUP BY graph)"


for _p in (16, 64, 256):
    add(f"w02_io_p{_p}", lambda s, d, p=_p: _io_table(s, d, p), _io_sql(_p))
for _p in (16, 64):
    add(f"w04_lookups_p{_p}", lambda s, d, p=_p: _lookups_table(s, d, p), _lookups_sql(_p))
add("w02_never_worse", lambda s, d: s.sql(_VERDICT, t=_io_table(s, d, P)), _VERDICT.replace("{t}", f"({_io_sql(P)})"))
add("w02_io_p1024", lambda s, d: cost(s, d, MAIN, 1024, METHODS, "auto-io"), cost_sql(MAIN, 1024, METHODS, "auto-io"))
#: Preprocessing counted as well: what a sequential method writes is moved twice.
_TWICE = "SELECT method, io_companion AS once, CASE WHEN method = 'rand_grid' THEN io_companion ELSE 2 * io_companion END AS with_preprocessing FROM {t}"
add("w02_doubled", lambda s, d: s.sql(_TWICE, t=cost(s, d, MAIN, 64, METHODS, "auto-io")), _TWICE.replace("{t}", f"({cost_sql(MAIN, 64, METHODS, 'auto-io')})"))
add("w03_phases", lambda s, d: _phases(s, d))
add("w05_model_accuracy", lambda s, d: _labelled([(g, QUERIES["model_accuracy" if g == MAIN else "model_accuracy_href_web"](s, d)) for g in (MAIN, "href_web")]), _union([(g, oracle.sql(ACCURACY, g)) for g in (MAIN, "href_web")]))
both("model_accuracy_href_web", ACCURACY, g="href_web")
LADDER_PARETO, LADDER_CORE = [1024, 2048, 4096, 8192, 16384], [512, 1024, 2048, 4096]
add("w06_pareto_scaling", lambda s, d: scaling(s, lambda n: graphs.pareto(s, n), LADDER_PARETO, lambda n: math.isqrt(n)))
add("w07_dense_core_scaling", lambda s, d: scaling(s, lambda n: graphs.dense_core(s, n), LADDER_CORE, lambda n: int(n**0.75)))


def _sweep(own: orient.Graph, p: int, colors: list[int]) -> DataFrame:
    rows = [(str(c), v["io"], v["lookups"]) for c, v in partition.price(own, p, colors).items()]
    return own.spark.createDataFrame(rows, "c1 string, io_companion long, lookups long")


def _sweep_sql(p: int, colors: list[int], g: str = MAIN, edges: str | None = None) -> str:
    text = f"SELECT (SELECT io FROM ({models.IO_GRID_MEASURED})) AS io_companion, (SELECT lookups FROM ({models.LOOKUPS_GRID})) AS lookups"
    return _union([(str(c), oracle.sql(text, g, p, c, edges)) for c in colors], "c1")


_POWERS = [1, 2, 4, 8, 16]
#: Regular degrees under 2 sqrt(p) - 1 put the worst in the middle; heavy tails put the best there.
SWEEPS = {
    "w08_c1_sweep": (lambda s, d: graph(s, d, "co_part"), 16, _POWERS, "co_part", None),
    "w08_c1_sweep_regular": (lambda s, d: orient.Graph(graphs.regular(s, 2000, 10)), 256, [1, 4, 16, 64, 256], MAIN, graphs.regular_sql(2000, 10)),
    "w08_c1_sweep_sparse_loads": (lambda s, d: graph(s, d, "co_part"), 16384, [1, 128, 16384], "co_part", None),
    "w09_c1_sweep": (lambda s, d: graph(s, d), 16, _POWERS, MAIN, None),
    "w09_c1_sweep_pareto": (lambda s, d: orient.Graph(graphs.pareto(s, 2000)), 64, [1, 2, 8, 32, 64], MAIN, graphs.pareto_sql(2000)),
}
for _k, (_f, _p, _cs, _g, _e) in SWEEPS.items():
    add(_k, lambda s, d, f=_f, p=_p, cs=_cs: _sweep(f(s, d), p, cs), _sweep_sql(_p, _cs, _g, _e))
add("w10_complete", lambda s, d: cost(s, d, "co_supply", P, METHODS, "auto-io"), cost_sql("co_supply", P, METHODS, "auto-io"))
add("w11_bipartite", lambda s, d: cost(s, d, "supply_bip", P, METHODS, "auto-io"), cost_sql("supply_bip", P, METHODS, "auto-io"))
add("w12_hub_star", lambda s, d: partition.seq_grid(graph(s, d, "hub_star"), p=P).cost().select("c1", "c2", "io_companion"), oracle.sql(f"SELECT (SELECT count(*) FROM {{b1}}) AS c1, (16 + (SELECT count(*) FROM {{b1}}) - 1) // (SELECT count(*) FROM {{b1}}) AS c2, io AS io_companion FROM ({models.IO_GRID_MEASURED})", "hub_star"))
_STAR = "SELECT (SELECT count(*) FROM {{a}}) AS m, io AS io_companion FROM ({})".format(models.IO_GRID_MEASURED)
add("w12_star_plus", lambda s, d: _star(s), oracle.sql(_STAR, MAIN, P, None, graphs.star_plus_sql(2000, 64)))


def _star(s: SparkSession) -> DataFrame:
    g = orient.Graph(graphs.star_plus(s, 2000, 64))
    return partition.seq_grid(g, p=P).cost().select(F.lit(g.m).cast("long").alias("m"), "io_companion")


#: Each method's exponent at the best and at the worst memory exponent, over mean-degree and variance exponents.
_RANGE = "SELECT a, e, min(rand_grid) AS rand_least, max(rand_grid) AS rand_most, min(source_range) AS source_least, max(source_range) AS source_most, max(rand_grid - source_range) AS gap FROM ({}) GROUP BY a, e"
both("w13_rates", _RANGE.format(models.RATES))


def _search_cost(s: SparkSession, d: str) -> DataFrame:
    """Triangles, and what each search does for them: elements compared by E1, pairs probed by T1."""
    g = graph(s, d)
    e1 = search.rho(g).select(F.lit("e1").alias("search"), F.col("rho").alias("compared"), F.lit(g.m).cast("long").alias("probes"))
    t1 = search.rho(g).select(F.lit("t1").alias("search"), F.lit(0).cast("long").alias("compared"), F.col("local").alias("probes"))
    found = _labelled([(k, consumers.consume(search.SEARCHES[k](g), "count")) for k in ("e1", "t1")], "search")
    return found.join(e1.unionByName(t1), "search")


_SEARCHED = """SELECT 'e1' AS search, (SELECT count(*) FROM {t}) AS triangles, CAST(sum(od * (od - 1) // 2 + od * ind) AS BIGINT) AS compared,
(SELECT count(*) FROM {a}) AS probes FROM {d} UNION ALL
SELECT 't1', (SELECT count(*) FROM {t}), 0, (SELECT count(*) FROM {a} x JOIN {a} y ON x.hi = y.hi AND y.lo < x.lo)"""
add("w14_t1_vs_e1", _search_cost, oracle.sql(_SEARCHED))
add("w15_lattice", lambda s, d: partition.lattice_example(s).groupBy("ell").agg(F.count(F.lit(1)).alias("pairs"), F.countDistinct("hi").alias("sources")), "SELECT ell, count(*) AS pairs, count(DISTINCT hi) AS sources FROM (SELECT h AS hi, l AS lo, CASE WHEN h IN (2, 5) THEN 3 WHEN l = 1 THEN 1 ELSE 2 END AS ell FROM range(1, 6) x(h) JOIN range(1, 6) y(l) ON l < h) GROUP BY ell")


def _seconds(s: SparkSession, d: str, speeds: dict) -> DataFrame:
    """The modelled time of each shape from counted I/O and lookups: the longer of the disk's arm and the processor's."""
    g = graph(s, d)
    compared, rows = search.rho(g).first()["rho"], []
    for c, v in partition.price(g, P, _POWERS).items():
        rows.append((c, v["io"], v["lookups"], max(v["io"] / speeds["disk"], compared / speeds["intersect"] + v["lookups"] / speeds["hash"])))
    return s.createDataFrame(rows, "c1 int, io long, lookups long, seconds double").withColumn("seconds", F.round("seconds", 6))


_S = models.SPEEDS
_TIMES = f"""SELECT CAST(c1 AS INT) AS c1, io_companion AS io, lookups, round(greatest(io_companion / CAST({_S['disk']} AS DOUBLE),
({oracle.sql('SELECT sum(od * (od - 1) / 2 + od * ind) FROM {d}')}) / CAST({_S['intersect']} AS DOUBLE) + lookups / CAST({_S['hash']} AS DOUBLE)), 6) AS seconds FROM ({_sweep_sql(P, _POWERS)})"""
add("w16_runtime_c1", lambda s, d: _seconds(s, d, models.SPEEDS), _TIMES)
add("w16_runtime_calibrated", lambda s, d: _seconds(s, d, tuning.calibrate(s, 200_000)))


def scaling(s: SparkSession, make: Callable[[int], DataFrame], sizes: list[int], memory: Callable[[int], int]) -> DataFrame:
    """I/O of the random grid, ranges of sources and the grid over a ladder of sizes, and the slope of its logarithm on that of n.

    Edges in all; the first two by their exact formulas, the grid by counting one primary colour and the root."""
    rows = []
    for n in sizes:
        g = orient.Graph(make(n))
        p = g.p_of(memory(n))
        rows.append(("rand_grid", n, g.m, (2 * partition.side(p) - 1) * g.m))
        io = s.sql(models.IO_SOURCE, ap=g.placed, bo=ranges.by_out(g, p)).first()["io"]
        rows.append(("source_range", n, g.m, io + g.m))
        rows.append(("seq_grid", n, g.m, min(v["io"] for v in partition.price(g, p, sorted({1, math.isqrt(p)})).values()) + g.m))
    df = s.createDataFrame(rows, "method string, n long, m long, io long")
    return df.groupBy("method").agg(F.round(F.regr_slope(F.log("io"), F.log("n")), 4).alias("rate"), F.max("n").alias("largest_n"), F.max("io").alias("largest_io"))


def _phases(s: SparkSession, d: str, names: tuple[str, ...] = ("co_customer", "co_supply", "href_web", "supply_bip")) -> DataFrame:
    """Seconds of making and writing the loads, of searching them, and in all, for the random and the sequential grid. Triangles are counted in the loads."""
    import time

    rows = []
    for name in names:
        g = graph(s, d, name)
        for make in (partition.rand_grid, lambda g, p: partition.seq_grid(g, p=p, c1="auto-io")):
            t0 = time.perf_counter()
            plan = make(g, p=P)
            plan.store()
            t1 = time.perf_counter()
            n = plan.sums().agg(F.coalesce(F.sum("triangles"), F.lit(0))).first()[0]
            t2 = time.perf_counter()
            rows.append((name, plan.name, t1 - t0, t2 - t1, t2 - t0, n))
    return s.createDataFrame(rows, "graph string, method string, preprocessing double, run double, total double, triangles long")
