"""What larger tables asked for: rows that grow with the input, not with the pairs, wedges or triangles in it."""

import itertools

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from trigrid import registry
from trigrid.operators import consumers, groups, load, orient, partition, ranges, search
from trigrid.sources import graphs
from trigrid.streaming import co_active


def test_streamed_counts_are_those_of_new_edges(spark, tmp_path):
    """a batch's triangles leave the state as one number a window, over several batches, in any order and with edges sent again."""
    rng = np.random.default_rng(5)
    batches = []
    for k in range(3):
        pairs = [(w, int(a), int(b)) for w in (1, 2) for a, b in rng.integers(0, 14, (25, 2))] + (batches[0][:9] if k else [])
        batches.append(pairs)
        rows = [(w, a, [b, b]) for w, a, b in pairs]
        spark.createDataFrame(rows, "start long, a long, bs array<long>").coalesce(1).write.mode("append").parquet(str(tmp_path / "edges"))
    stream = spark.readStream.schema("start long, a long, bs array<long>").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "edges"))
    key, store = "spark.sql.streaming.stateStore.providerClass", "org.apache.spark.sql.execution.streaming.state.RocksDBStateStoreProvider"
    before = spark.conf.get(key)
    spark.conf.set(key, store)
    try:
        found = co_active.run(co_active.incremental_counts(stream)).collect()
    finally:
        spark.conf.set(key, before)
    assert len(found) <= 6
    for w in (1, 2):
        near = {tuple(sorted(e)) for b in batches for v, *e in b if v == w and e[0] != e[1]}
        want = sum({(a, b), (a, c), (b, c)} <= near for a, b, c in itertools.combinations(range(14), 3))
        assert want and sum(r["triangles"] for r in found if r["start"] == w) == want


def test_lists_of_a_window_hold_its_edges(spark):
    users = spark.createDataFrame([(1, [2, 5, 9]), (2, [4]), (3, [])], "start long, users array<long>")
    found = co_active.later_of(users).select("start", "a", F.explode("bs").alias("b"))
    assert sorted(map(tuple, found.collect())) == sorted(map(tuple, co_active.edges_of(users).select("start", "a", "b").collect())) == [(1, 2, 5), (1, 2, 9), (1, 5, 9)]


def test_groups_alone_are_cliques_without_lists(spark):
    """Groups that share no member are added up by rank, others are searched, and ids are those of the whole graph."""
    rng = np.random.default_rng(11)
    alone = [(g, 100 * g + k) for g, n in ((1, 40), (2, 7), (3, 2), (4, 1), (5, 40)) for k in rng.permutation(n).tolist()]
    shared = [(int(g), int(u)) for g, u in zip(rng.integers(50, 56, 120), rng.integers(2000, 2030, 120), strict=True)]
    for held, methods in ((alone, ("t1",)), (alone + shared, ("t1", "e6"))):
        df = spark.createDataFrame(held, "s int, u long")
        g = groups.Groups(df.select("s", F.col("u").alias("a")).distinct(), ["s"], len({u for _, u in held}), 2)
        pairs = df.distinct().alias("x").join(df.distinct().alias("y"), "s").where("x.u < y.u").select(F.col("x.u").alias("a"), F.col("y.u").alias("b"))
        plain = orient.Graph(pairs)
        want = sorted(map(tuple, consumers.digest(search.list_sql(plain)).select("hi", "triangles", "mids", "lows", "products").collect()))
        for method in methods:
            assert sorted(map(tuple, search.sums(g, method).select("hi", "triangles", "mids", "lows", "products").collect())) == want
        assert orient.profile(g).first() == orient.profile(plain).first()
        assert sorted(map(tuple, g.degrees.select("id", "od", "ind").collect())) == sorted(map(tuple, plain.degrees.collect()))
        assert "lists" not in g._kept and (held is not alone or "rest" not in g._kept)


def test_prefix_sums_cross_blocks(spark):
    rows = [(g, i) for g in (1, 2) for i in range(g, 40, 3)]
    found = ranges.before(spark.createDataFrame(rows, "s int, id long"), ["s"], block=4, sums={"c": "1L", "t": "id"}).collect()
    for r in found:
        less = [i for g, i in rows if g == r["s"] and i < r["id"]]
        assert (r["c"], r["t"]) == (len(less), sum(less))


def test_costs_are_counted_without_the_arcs_that_loads_see(spark):
    """what counts() says is what cut() gives, whatever the bounds, and no plan is written for its cost."""
    rng = np.random.default_rng(2)
    n = 60
    for _ in range(60):
        lists = [(h, np.flatnonzero(rng.random(h - 1) < rng.choice([0.05, 0.4, 0.95])) + 1) for h in range(2, n)]
        lists = [(h, x) for h, x in lists if len(x)]
        hi, count, lo = np.array([h for h, _ in lists]), np.array([len(x) for _, x in lists]), np.concatenate([x for _, x in lists])
        some = lambda most: sorted({1, *rng.integers(1, n, rng.integers(0, most)).tolist()})
        primary = some(9)
        cutter = partition.Cutter(primary, [(k, s) for k in range(1, len(primary) + 1) for s in some(20)], n, prune=bool(rng.random() < 0.7), reuse=bool(rng.random() < 0.7))
        made = list(cutter.cut(hi, count, lo))
        want = sum(int((~own).sum()) for _, own, *_ in made), sum(int(hit.sum()) for *_, hit, _ in made)
        batch = pa.RecordBatch.from_arrays([pa.array(hi), pa.array([x.tolist() for _, x in lists])], names=["hi", "nbrs"])
        for steps in (50, 1_000_000):
            assert tuple(next(cutter.counts(iter([batch]), steps)).to_pylist()[0].values()) == want
    g = orient.Graph(graphs.pareto(spark, 200))
    plans = [f(g, p=9) for f in (partition.rand_grid, partition.dest_range, partition.source_range, partition.seq_grid)]
    counted = [p.cost().first() for p in plans]
    assert all(p.stored is None for p in plans)
    for p, c in zip(plans, counted, strict=True):
        p.store()
        assert p.cost().first() == c


def test_in_lists_are_searched_by_loads(spark):
    """a search of the ranges with (hi, mid) resident shuffles what its loads see, once, and no wedge; arcs shipped are those of the definition."""
    g = orient.Graph(graphs.pareto(spark, 150, mean=12.0))
    arcs = {tuple(r) for r in g.arcs.select("hi", "lo").collect()}
    want = sorted((h, m, v) for h, m in arcs for w, v in arcs if w == m and (h, v) in arcs)
    assert len(want) > 50
    for end, of in (("source", 0), ("dest", 1)):
        for p in (1, 6):
            plan = partition.range1d(g, "hm", end, p=p)
            found = plan.triangles()
            assert found._jdf.queryExecution().executedPlan().toString().count("Exchange") == 1
            assert sorted(map(tuple, found.collect())) == want
            bounds = plan.bounds.collect()
            color = lambda x, b=bounds: next(r["k"] for r in b if r["lo_id"] <= x < r["hi_id"])
            seen = set()
            for x in {v for _, v in arcs}:
                ups = sorted(h for h, v in arcs if v == x)
                for c in {color(y) for y in ups}:
                    first = min(y for y in ups if color(y) == c)
                    if end == "source":
                        seen |= {(c, y, x) for y in ups if y < first}
                    elif c != color(x) and first < ups[-1]:
                        seen |= {(c, y, x) for y in ups if y >= first}
            assert sorted(map(tuple, plan.shipped.collect())) == sorted(seen)
            assert sorted(map(tuple, plan.remote.collect())) == sorted((color(a[of]), *a) for a in arcs)
            assert (plan.cost().first()["io_companion"], plan.companion().agg(F.sum("edges")).first()[0] or 0) == (len(seen), len(seen))
            assert plan.cost().first()["lookups"] == len(arcs) - len({v for _, v in arcs})
            assert plan.loads().agg(F.sum("load")).first()[0] == g.m


def test_profiles_come_one_graph_after_another(spark, sf_dir):
    """the table of profiles is rows that are known, not one job over all graphs whose shuffles stand side by side."""
    names = ("co_customer", "href_host")
    table = registry._profiles(spark, sf_dir, names)
    assert "Exchange" not in table._jdf.queryExecution().executedPlan().toString()
    want = registry._labelled([(g, orient.profile(registry.graph(spark, sf_dir, g))) for g in names])
    assert sorted(map(tuple, table.collect())) == sorted(map(tuple, want.collect()))
    assert [(f.name, f.dataType) for f in table.schema.fields] == [(f.name, f.dataType) for f in want.schema.fields]


def test_phases_count_in_loads(spark, monkeypatch):
    """a plan's triangles are added up in its loads, by bits where a matrix of bytes would be too large; no row is one triangle."""
    g = orient.Graph(graphs.complete(spark, 90))
    for plan in (partition.rand_grid(g, p=4), partition.seq_grid(g, p=4, c1="auto-io")):
        found = plan.sums()
        assert found.count() <= 4 * g.n
        per = found.groupBy("hi").agg(*(F.sum(c).alias(c) for c in ("triangles", "mids", "lows", "products")))
        want = consumers.digest(plan.triangles()).select("hi", "triangles", "mids", "lows", "products")
        assert sorted(map(tuple, per.collect())) == sorted(map(tuple, want.collect()))
    counts = {r["triangles"] for r in registry._phases(spark, "/root/testdata/sf0.001", ("href_web",)).collect()}
    assert counts == {registry.QUERIES["profile_href_web"](spark, "/root/testdata/sf0.001").first()["triangles"]}
    rng = np.random.default_rng(3)
    hi, lo = np.nonzero(np.tril(rng.random((70, 70)) < 0.7, -1))
    sums = lambda: sorted(r for b in load.Sums(hi, lo, np.ones(len(hi), bool)).rest() for r in zip(*(c.to_pylist() for c in b.columns), strict=True))
    want, near, listed = sums(), np.zeros((70, 70), bool), load.Load.close
    near[hi, lo] = True
    assert sum(r[1] for r in want) == int((near.astype(int) @ near.astype(int) * near).sum())
    monkeypatch.setattr(load, "SHORT", 0)
    monkeypatch.setattr(load.Load, "close", lambda *a: (_ for _ in ()).throw(AssertionError("one by one")))
    for cells in (8 * 69 * 70, 69 * 70 // 8 + 1):
        monkeypatch.setattr(load, "MATRIX", cells if cells > 69 * 70 else 69 * 69 // 8 + 1)
        monkeypatch.setattr(load, "LOOKED", 1000)
        assert sums() == want
    monkeypatch.setattr(load.Load, "close", listed)
