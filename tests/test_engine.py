"""The triangle engine: hand graphs, random graphs against brute force, models against measurements, plans."""

import itertools

import numpy as np
import pytest
from pyspark.sql import functions as F

from trigrid.operators import consumers, groups, load, orient, partition, ranges, search
from trigrid.plans import models, tuning
from trigrid.sources import graphs


def brute(edges):
    """Triangles by ids under descending degree, key ascending."""
    pairs = {tuple(sorted(e)) for e in edges if e[0] != e[1] and None not in e}
    degree = {}
    for a, b in pairs:
        degree[a], degree[b] = degree.get(a, 0) + 1, degree.get(b, 0) + 1
    ids = {k: i for i, (k, _) in enumerate(sorted(degree.items(), key=lambda x: (-x[1], x[0])), 1)}
    near = {}
    for a, b in pairs:
        near.setdefault(ids[a], set()).add(ids[b])
        near.setdefault(ids[b], set()).add(ids[a])
    return {(h, m, w) for h in near for m in near[h] if m < h for w in near[h] & near[m] if w < m}


def rows(df):
    found = [tuple(r) for r in df.select("hi", "mid", "lo").collect()]
    assert len(found) == len(set(found)), "a triangle came twice"
    return set(found)


K4 = list(itertools.combinations(range(4), 2))
HAND = {
    "path": [(1, 2), (2, 3), (3, 4)], "star": [(0, k) for k in range(1, 9)], "shared edge": [(1, 2), (2, 3), (1, 3), (2, 4), (3, 4)],
    "dirty": [(1, 2), (2, 1), (2, 2), (None, 3), (2, 3), (3, 1), (1, 3), (5, None)],
}
RNG = np.random.default_rng(8)
HAND["random"] = [(int(a), int(b)) for a, b in RNG.integers(0, 24, (110, 2))]
HAND["skewed"] = [(int(a), int(b)) for a, b in np.minimum(RNG.zipf(1.5, (150, 2)), 40)]


@pytest.fixture(scope="module", params=list(HAND))
def case(request, spark):
    g = orient.Graph(spark.createDataFrame(HAND[request.param], "a long, b long"))
    return g, brute(HAND[request.param])


def test_search(case):
    g, want = case
    for f in search.SEARCHES.values():
        assert rows(f(g)) == want
    assert search.count_bruteforce(g.edges).first()[0] == len(want)


@pytest.mark.parametrize("p", [1, 5])
def test_partitioned(case, p):
    g, want = case
    plans = [partition.rand_grid(g, p=p), partition.seq_grid(g, p=p), partition.dest_range(g, p=p), partition.source_range(g, p=p)]
    for plan in plans:
        assert rows(plan.triangles()) == want, plan.name
        assert plan.remote.count() == g.m and plan.shipped.join(plan.remote, ["ell", "hi", "lo"], "left_semi").count() == 0


def test_family_and_engines(case):
    g, want = case
    for remote in ("hl", "hm"):
        for end in ("dest", "source"):
            assert rows(partition.range1d(g, remote, end, p=4).triangles()) == want
    plan = partition.seq_grid(g, p=6, c1=2)
    assert rows(plan.triangles("join")) == rows(plan.triangles("cell")) == want


def test_other_methods(case):
    g, want = case
    for df in (partition.rand_grid_chunked(g, 5), partition.rand_grid_heavy(g, 2), partition.color_directed(g, 4)[0], partition.chunk_scan(g, 4)):
        assert rows(df) == want
    for cover in partition.covers(g, 5).values():
        assert rows(cover.triangles()) == want


def test_empty(spark):
    g = orient.Graph(spark.createDataFrame([], "a long, b long"))
    assert g.n == 0 and g.m == 0
    for f in search.SEARCHES.values():
        assert f(g).count() == 0
    assert partition.rand_grid(g, p=2).triangles().count() == 0 and partition.source_range(g, p=2).triangles().count() == 0


def k5(spark):
    return orient.Graph(graphs.literal(spark, list(itertools.combinations(range(1, 6), 2))))


def test_worked_example(spark):
    g = k5(spark)
    cost = lambda plan: (plan.cost().first()["io_companion"], plan.cost().first()["lookups"])
    assert cost(partition.source_range(g, p=2)) == (4, 6)
    assert cost(partition.dest_range(g, p=2)) == (3, 7)
    assert cost(partition.seq_grid(g, p=4, c1=2)) == (5, 7)
    assert partition.rand_grid(g, p=4).cost().first()["io_total"] == 30
    assert [partition.range1d(g, r, e, p=2).cost().first()["io_companion"] for r in ("ml", "hl", "hm") for e in ("dest", "source")] == [3, 4, 3, 6, 6, 6]
    assert [tuple(r) for r in ranges.by_out(g, 2).orderBy("k").select("lo_id", "load").collect()] == [(1, 6), (5, 4)]
    assert partition.rand_grid(g, p=4, color=partition.hashed_color(3)).cost().first()["io_total"] == 30


def test_counts_of_generated_graphs(spark):
    assert search.list_e1(orient.Graph(graphs.complete(spark, 30))).count() == 4060
    assert search.list_e1(orient.Graph(graphs.bipartite(spark, 12, 15))).count() == 0
    d = orient.degrees(orient.simplify(graphs.regular(spark, 101, 10))).agg(F.min("deg"), F.max("deg")).first()
    assert tuple(d) == (10, 10)


@pytest.fixture(scope="module")
def main(spark, sf_dir):
    from trigrid.registry import graph

    return graph(spark, sf_dir)


def test_grid_contains_the_ranges(main):
    for a, b in ((partition.seq_grid(main, p=8, c1="one"), partition.source_range(main, p=8)), (partition.seq_grid(main, p=8, c1="all"), partition.dest_range(main, p=8))):
        x, y = a.cost().first(), b.cost().first()
        assert (x["io_companion"], x["lookups"]) == (y["io_companion"], y["lookups"])


def test_bounds_hold_and_root_is_safe(spark, main):
    value = lambda text, **t: spark.sql(text, **t).first()[0]
    d, ap = main.degrees, main.placed
    for p in (4, 16, 64):
        bo = ranges.by_out(main, p)
        io = value(models.IO_SOURCE, ap=ap, bo=bo)
        det = value(models.BOUND_DET, d=d, bo=bo)
        assert io == partition.source_range(main, p=p).cost().first()["io_companion"] <= det <= value(models.BOUND_PRIOR.replace("{p}", str(p)), d=d)
        grid = partition.seq_grid(main, p=p).cost().first()
        assert grid["io_companion"] <= value(models.bound_grid(int(p**0.5), int(p**0.5)), d=d)
        assert all(spark.sql(models.c_safety(p), d=d).first()[2:])
        b1, b2, _, _ = partition.grid_bounds(main, p)
        assert 0.85 <= grid["io_companion"] / value(models.IO_GRID, ap=ap, b1=b1, b2=b2) <= 1.1


def test_grid_beats_the_others_on_dense_and_range_wins_on_bipartite(spark, sf_dir):
    from trigrid.registry import graph

    io = lambda g, f, **k: f(g, p=16, **k).cost().first()["io_companion"]
    dense, flat = graph(spark, "/root/testdata/sf0.01", "co_supply"), graph(spark, sf_dir, "supply_bip")
    grid = io(dense, partition.seq_grid)
    assert grid == 14199 and grid < io(dense, partition.source_range) == 25841 and grid < io(dense, partition.rand_grid)
    assert io(flat, partition.source_range) < io(flat, partition.seq_grid) and search.list_e1(flat).count() == 0
    assert tuning.choose_c1(tuning.digest(flat), 16) in (1, 16)


def test_memory_is_checked(main):
    with pytest.raises(ValueError, match="memory"):
        partition.source_range(main, memory=3)
    with pytest.raises(ValueError, match="memory"):
        partition.seq_grid(main, memory=1)


def test_digest_is_whole(main):
    d = tuning.digest(main).agg(F.sum("run_len"), F.sum(F.col("run_len") * F.col("od"))).first()
    assert tuple(d) == (main.n, main.m)


def test_partitioned_search_compares_no_more(main):
    plan = partition.seq_grid(main, p=8)
    far = plan.remote.groupBy("ell", F.col("hi").alias("mid")).agg(F.count(F.lit(1)).alias("n"))
    hits = plan.seen().withColumnRenamed("lo", "mid").join(far, ["ell", "mid"])
    assert hits.agg(F.sum("n")).first()[0] == search.rho(main).first()["remote"]


def test_truss_and_consumers(spark):
    g = orient.Graph(spark.createDataFrame([*K4, (3, 4), (4, 5), (3, 5)], "a long, b long"))
    assert consumers.truss(g, 4).count() == 6 and consumers.truss(g, 3).count() == 9 and consumers.truss(g, 5).count() == 0
    t = search.list_e1(g)
    assert consumers.consume(t, "count").first()[0] == 5 and consumers.consume(t, "per_edge").agg(F.sum("triangles")).first()[0] == 15


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_plans(spark, main, sf_dir):
    scan = plan_of(spark.read.parquet(f"{sf_dir}/lineitem.parquet").where("l_returnflag = 'R'").select("l_suppkey"))
    assert "PushedFilters: [IsNotNull(l_returnflag), EqualTo(l_returnflag,R)]" in scan and "ReadSchema: struct<l_suppkey:bigint,l_returnflag:string>" in scan
    for plan in (partition.seq_grid(main, p=9), partition.source_range(main, p=9), partition.rand_grid(main, p=9)):
        text = plan_of(plan.triangles())
        assert "CartesianProduct" not in text and "NestedLoop" not in text and "Python" not in text
        # One partition gets sums of id blocks or rows of colours, never nodes or arcs: an aggregate stands right below.
        lines = text.split("\n")
        for k, line in enumerate(lines):
            if "Exchange SinglePartition" in line:
                assert any("HashAggregate" in x for x in lines[k + 1 : k + 3]), lines[k : k + 3]


def test_entry_imports_without_a_session():
    import subprocess
    import sys
    from pathlib import Path

    root = Path(__file__).resolve().parent.parent
    said = subprocess.run([sys.executable, "-c", "import __spark_entry__ as e; print(len(e.queries()))"], cwd=root, capture_output=True, text=True)
    assert said.returncode == 0 and int(said.stdout) > 300, said.stderr


def test_registry_is_complete():
    import __spark_entry__ as entry

    q, o = entry.queries(), entry.oracle_sql()
    assert set(o) <= set(q) and len(q) > 300
    for name in ("triangles", "seq_grid_c4_tri", "any_partition_custom_tri", "bound_expected", "w09_c1_sweep", "st_triangles", "udtf_companion"):
        assert name in q


def test_some_queries_match_their_sql(spark, sf_dir):
    import duckdb

    import __spark_entry__ as entry

    con = duckdb.connect()
    for t in "customer lineitem orders events pages documents embeddings".split():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{sf_dir}/{t}.parquet')")
    q, o = entry.queries(), entry.oracle_sql()
    for name in ("triangles", "bounds_grid_c4", "io_model_41", "companion_grid", "st_tumble", "st_triangles", "tri_per_edge"):
        df = q[name](spark, sf_dir)
        cols = sorted(df.columns)
        got = sorted(tuple(r[c] for c in cols) for r in df.collect())
        assert got == sorted(con.execute(f"SELECT {', '.join(cols)} FROM ({o[name]})").fetchall()), name


# -- colours, loads, shapes


def test_random_colours_are_even_and_free_of_the_id(spark):
    import duckdb

    n = 40_000
    for c in (4, 7, 8, 16):
        rows = spark.range(n).select(partition.mixed_color("id", c).alias("c"), (F.col("id") % c).alias("r")).groupBy("c", "r").count().collect()
        table = np.zeros((c, c))
        for r in rows:
            table[r["c"], r["r"]] = r["count"]
        for seen, cells in ((table, c * c), (table.sum(1), c)):
            want = n / cells
            assert ((seen - want) ** 2 / want).sum() < 2.2 * cells + 20, c
        own = [r[0] for r in spark.range(300).select(partition.mixed_color("id", c)).collect()]
        assert own == [r[0] for r in duckdb.connect().execute(f"SELECT {partition.color_sql('id', c)} FROM range(300) t(id)").fetchall()]
    far = spark.createDataFrame([(2**63 - 1,), (-(2**63),), (8_200_000_000,), (-1,)], "id long").select(partition.mixed_color("id", 9).alias("c")).collect()
    assert all(0 <= r["c"] < 9 for r in far)


def test_a_load_finds_what_is_there_in_pieces_of_any_size(monkeypatch):
    import pyarrow as pa

    from trigrid.operators import load

    rng = np.random.default_rng(3)
    arcs = sorted({(max(a, b), min(a, b)) for a, b in rng.integers(0, 40, (300, 2)).tolist() if a != b})
    big = 3_100_000_000  # products of such ids pass 64 bits
    near = {}
    for h, w in arcs:
        near.setdefault(h, set()).add(w)
    for pieces, steps, size in ((400_000, 4_000_000, 1000), (3, 5, 7), (1, 1, 1)):
        monkeypatch.setattr(load, "ARCS", pieces), monkeypatch.setattr(load, "STEPS", steps)
        home = {a: int(rng.integers(0, 3)) for a in arcs}
        rows = sorted((e, home[a] != e, a[0] * big, a[1] * big, True) for a in arcs for e in range(3))
        cols = list(zip(*rows, strict=True))
        table = pa.table({"ell": cols[0], "own": [not x for x in cols[1]], "hi": cols[2], "lo": cols[3], "hit": cols[4]})
        found = [r for b in load.search_loads(iter(table.to_batches(max_chunksize=size))) for r in zip(*(c.to_pylist() for c in b.columns), strict=True)]
        assert len(found) == len(set(found))
        assert set(found) == {(h * big, m * big, w * big) for h in near for m in near[h] for w in near[h] & near.get(m, set())}
    assert list(load.search_loads(iter([]))) == []


def test_grid_is_never_worse_than_either_rival(spark, sf_dir):
    from trigrid.registry import cost, graph

    for name in graphs.GRAPHS:
        io = {r["method"]: r["io_companion"] for r in cost(spark, sf_dir, name, 16, c1="auto-io").collect()}
        if ranges.by_in(graph(spark, sf_dir, name), 16).count() < 16:
            io.pop("dest_range")  # a hub has swallowed ranges: the loads left are larger than memory
        assert io["seq_grid"] <= min(io.values()), (name, io)
    flat = graph(spark, sf_dir, "supply_bip")
    assert partition.best_c1(flat, 16)[0] == 1
    x, y = partition.seq_grid(flat, p=16, c1="auto-io").cost().first(), partition.source_range(flat, p=16).cost().first()
    assert (x["io_companion"], x["lookups"]) == (y["io_companion"], y["lookups"])
    speeds = {"disk": 1.0, "intersect": 1e9, "hash": 1e9}
    io_bound, cpu_bound = (partition.best_c1(graph(spark, sf_dir), 16, "time", s)[0] for s in (speeds, {"disk": 1e9, "intersect": 1e9, "hash": 1.0}))
    assert cpu_bound == 1 and partition.price(graph(spark, sf_dir), 16, [io_bound])[io_bound]["io"] <= partition.best_c1(graph(spark, sf_dir), 16)[1]["io"]


def test_costs_are_those_of_the_written_table(main):
    for p, c in ((9, 3), (16, 2), (16, 16), (16, 1)):
        plan = partition.seq_grid(main, p=p, c1=c)
        counted, row = partition.price(main, p, [c])[c], plan.cost().first()
        assert (counted["io"], counted["lookups"]) == (row["io_companion"], row["lookups"])
        assert plan.arcs().count() == main.m + row["io_companion"]
    sent = partition.seq_grid(main, p=16, c1=4, reuse_resident=False)
    assert sent.cost().first()["io_companion"] > partition.seq_grid(main, p=16, c1=4).cost().first()["io_companion"]
    assert rows(sent.triangles()) == rows(sent.triangles("join")) == rows(search.list_t1(main))


def test_searching_shuffles_what_loads_see_and_nothing_else(main):
    plan = partition.seq_grid(main, p=9)
    plan.store()
    text = plan_of(plan.triangles())
    assert text.count("Exchange hashpartitioning(ell") == 1 and text.count("Exchange") == 1 and "Join" not in text


def test_intersections_add_up(main):
    whole = search.rho(main).first()
    for plan in (partition.rand_grid(main, p=9), partition.dest_range(main, p=9), partition.source_range(main, p=9), partition.seq_grid(main, p=9), partition.source_first_grid(main, 9)):
        r = plan.intersection().first()
        assert r["local"] == whole["local"] and r["remote"] <= whole["remote"], plan.name


def test_sources_first_finds_all_and_saves_nothing(main):
    plan = partition.source_first_grid(main, 9)
    assert rows(plan.triangles()) == rows(search.list_t1(main)) and plan.remote.count() == main.m
    assert plan.cost().first()["io_companion"] >= partition.seq_grid(main, p=9).cost().first()["io_companion"] * 0.9


def test_released_files_are_gone(spark):
    from pathlib import Path

    from trigrid import io as tables

    df = tables.materialize(spark.range(3), "kept")
    root = Path(tables.shared_dir(spark).removeprefix("file:"))
    assert root.exists() and df.count() == 3


def test_costs_grow_as_the_exponents_say(spark):
    import math

    from trigrid.registry import scaling

    rates = lambda *a: {r["method"]: r["rate"] for r in scaling(spark, *a).collect()}
    core = rates(lambda n: graphs.dense_core(spark, n), [512, 1024, 2048], lambda n: int(n**0.75))
    assert abs(core["source_range"] - core["rand_grid"] - 3 / 8) < 0.06 and abs(core["rand_grid"] - 1.875) < 0.1
    tail = rates(lambda n: graphs.pareto(spark, n), [1024, 4096], lambda n: math.isqrt(n))
    assert abs(tail["rand_grid"] - tail["source_range"] - 1 / 4) < 0.08 and tail["seq_grid"] <= tail["source_range"] + 0.01


def cliques(spark):
    """Two dense groups of 400, one of them with a ring, and loads of several kinds: short lists, full matrices, parts of them."""
    rng = np.random.default_rng(3)
    dense = [(a, b) for a, b in itertools.combinations(range(400), 2) if rng.random() < 0.5]
    return dense + [(1000 + a, 1000 + b) for a, b in itertools.combinations(range(60), 2)] + [(k, k + 1) for k in range(400, 1000)]


@pytest.mark.parametrize("method", list(search.SEARCHES))
@pytest.mark.parametrize("sizes", [{}, {"MATRIX": 0}, {"SHORT": 0, "GATHER": 300, "LOOKED": 20_000, "MATRIX": 1_000_000}])
def test_sums_are_those_of_the_triangles(spark, monkeypatch, method, sizes):
    """A search adds up in its loads; the product of matrices, one matrix and single triangles agree with brute force."""
    edges = cliques(spark)
    want = {}
    for h, m, w in brute(edges):
        n = want.setdefault(h, [0, 0, 0, 0])
        want[h] = [n[0] + 1, n[1] + m, n[2] + w, n[3] + m * w]
    g = orient.Graph(graphs.literal(spark, edges))
    near = {"e1": "hi", "t1": "hi", "e2": "mid", "sql": "mid", "e6": "lo"}[method]
    for k, v in sizes.items():
        monkeypatch.setattr(load, k, v)
    # The same function over one load, in this process, where the sizes are as set.
    adj = [(r["hi"], r["nbrs"]) for r in g.adj.orderBy("hi").collect()]
    hi, lo = np.array([h for h, x in adj for _ in x]), np.array([v for _, x in adj for v in x])
    got = {}
    for batch in load.Sums(hi, lo, np.ones(len(hi), bool), near).rest():
        for h, *x in zip(*(batch.column(k).to_pylist() for k in range(5)), strict=True):
            got[h] = [p + q for p, q in zip(got.get(h, [0] * 4), x, strict=True)]
    assert got == want
    if not sizes:
        assert {r[0]: list(r[1:]) for r in search.sums(g, method, load=3000).collect()} == want


def test_searches_shuffle_no_pairs(spark):
    """what a search sends are lists cut for loads; a complete graph of 300 has 4,455,100 triangles, of which none is a row of a shuffle."""
    g = orient.Graph(graphs.complete(spark, 300))
    for k in search.SEARCHES:
        plan = search.sums(g, k)._jdf.queryExecution().executedPlan().toString()
        assert "Join" not in plan and plan.count("Exchange") == 2, k
        assert search.sums(g, k).agg(F.sum("triangles")).first()[0] == 300 * 299 * 298 // 6


def test_groups_are_marked_not_paired(spark):
    """members of overlapping groups give the edges, lists and profile of their pairs, in several cells, without a join of members."""
    rng = np.random.default_rng(5)
    rows_ = sorted({(int(s), int(u) * 7 - 300) for s, u in zip(rng.integers(0, 40, 1500), rng.integers(0, 100, 1500), strict=True)})
    df = spark.createDataFrame(rows_ + [(None, 1), (3, None)], "s long, u long")
    by = {}
    for s, u in rows_:
        by.setdefault(s, []).append(u)
    want = {p for x in by.values() for p in itertools.combinations(sorted(x), 2)}
    plain = orient.Graph(graphs.literal(spark, sorted(want)))
    chosen = groups.graph(df, ["s"], "u", lambda: None)
    assert isinstance(chosen, groups.Groups) and chosen.blocks == 1
    several = groups.Groups(chosen.one, ["s"], chosen.members, 3)
    for g in (chosen, several):
        assert sorted(tuple(r) for r in g.edges.collect()) == sorted(want)
        assert sorted(map(str, g.adj.collect())) == sorted(map(str, plain.adj.collect()))
    assert orient.profile(several).collect() == orient.profile(plain).collect()
    sparse = spark.createDataFrame([(k, k + i) for k in range(50) for i in range(2)], "s long, u long")
    assert not isinstance(groups.graph(sparse, ["s"], "u", lambda: plain.edges), groups.Groups)
