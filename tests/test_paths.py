"""The hand-checkable graph: distances, counters of both modes, certificate, parents."""

import pytest

from sparkpaths.operators import advisor, baselines, engine, results
from sparkpaths.sources import tables
from sparkpaths.streaming.updates import update_distances

EDGES = [(0, 1, 2), (0, 2, 9), (1, 2, 3), (1, 3, 8), (2, 3, 2), (3, 4, 4), (2, 4, 12), (4, 5, 1), (0, 5, 30)]
DIST = {0: 0, 1: 2, 2: 5, 3: 7, 4: 11, 5: 12}


@pytest.fixture(scope="module")
def arcs(spark):
    return tables.symmetrise(spark.createDataFrame(EDGES, "src long, dst long, w long"))


def dist(df):
    return {r["id"]: r["dist"] for r in df.collect()}


@pytest.mark.parametrize(("delta", "mode", "golden"), [(10, engine.STATIC, (2, 6, 21, 8, 8, 2)), (10, engine.DYNAMIC, (2, 6, 19, 8, 8, 2)), (100, engine.STATIC, (1, 6, 37, 13, 12, 10))])
@pytest.mark.parametrize("fuse_below", [engine.FUSE_ARCS, 0])
def test_counters(arcs, delta, mode, golden, fuse_below):
    run = engine.run_delta(arcs, [0], delta, mode, 4, fuse_below=fuse_below)
    s = run.summary()
    assert dist(run.distances) == DIST
    assert tuple(s[k] for k in ("epochs", "light_phases", "requests", "relaxed", "bucket_moves", "collisions")) == golden


def test_baselines_and_certificate(arcs):
    assert dist(baselines.dijkstra_local(arcs, [0])) == DIST
    d, _ = baselines.bellman_ford(arcs, 0, True, 4)
    assert dist(d) == DIST
    row = results.violations(d, arcs).first()
    assert (row["violated_arcs"], row["without_parent"]) == (0, 0)
    assert results.extract_path(results.parents(d, arcs), 5, 0) == [0, 1, 2, 3, 4, 5]


def test_insertions_only_lower(spark, arcs):
    d, _ = baselines.bellman_ford(arcs, 0, True, 4)
    new = tables.symmetrise(spark.createDataFrame([(0, 3, 1)], "src long, dst long, w long"))
    assert dist(update_distances(d, arcs, new)) == {0: 0, 1: 2, 2: 3, 3: 1, 4: 5, 5: 6}


def test_rejections(spark, arcs):
    with pytest.raises(ValueError):
        engine.run_delta(spark.createDataFrame([(0, 1, 0)], "src long, dst long, w long"), [0], 1)
    with pytest.raises(ValueError):
        engine.run_delta(arcs, [77], 1)


@pytest.mark.parametrize("fuse_below", [engine.FUSE_ARCS, 0])
def test_zero_weights_where_they_are_allowed(spark, fuse_below):
    arcs = tables.symmetrise(spark.createDataFrame([(0, 1, 0), (1, 2, 5), (2, 3, 0), (0, 3, 9)], "src long, dst long, w long"))
    for delta in (3, 0):
        assert dist(engine.run_delta(arcs, [0], delta, engine.DYNAMIC, 4, fuse_below=fuse_below, zero=True).distances) == {0: 0, 1: 0, 2: 5, 3: 5}
    assert {r["sid"]: r["total"] for r in results.closeness(arcs, [0, 3], 3, zero=True).collect()} == {0: 10, 3: 10}


def test_kept_state_carries_no_guess_of_its_size(spark, arcs):
    from sparkpaths.plans.layout import ensure_checkpoints, kept

    ensure_checkpoints(spark)
    state, sizes = arcs, []
    for _ in range(5):
        state = kept(state.join(arcs.select("src", "dst"), ["src", "dst"], "left"))
        sizes.append(len(str(state._jdf.queryExecution().optimizedPlan().stats().sizeInBytes())))
    assert sizes[0] == sizes[-1] and state.count() == arcs.count()


def test_advice():
    assert [advisor.advise(k, c) for k, c in (("random", 4), ("skewed", 4), ("skewed", 128), ("grid", 2), ("real", 38))] == [("static", 0.01), ("static", 0.01), ("dynamic", 0.01), ("static", 0.6), ("static", 0.01)]


def test_work_is_counted_where_it_happens(arcs, monkeypatch):
    monkeypatch.setattr(engine, "deal_evenly", lambda requests, slots: requests.repartition(1))
    for mode in (engine.DYNAMIC, engine.DYNAMIC_ALL):
        run = engine.run_delta(arcs, [0], 10, mode, 4, fuse_below=0)
        assert dist(run.distances) == DIST and run.summary()["imbalance"] == 1.0


def test_a_hub_is_spread(spark):
    """Node 0 holds half of the arcs: its requests are made by all tasks and relaxed in even shares."""
    from pyspark.sql import functions as F

    from sparkpaths.plans.layout import loop_settings

    star = tables.symmetrise(spark.range(1, 2001).select(F.lit(0).cast("long").alias("src"), F.col("id").alias("dst"), F.lit(1).cast("long").alias("w")))
    seen, make = [], engine.make_requests

    def watched(*a):
        made = make(*a)
        seen.append([r["count"] for r in made.groupBy(F.spark_partition_id().alias("p")).count().collect()])
        return made

    with pytest.MonkeyPatch.context() as m, loop_settings(spark, 4):
        m.setattr(engine, "make_requests", watched)
        run = engine.run_delta(star, [0], 10, engine.DYNAMIC, 4, fuse_below=0)
    assert sum(seen[0]) == 2000 and max(seen[0]) < 1000
    assert max(run.log[0].work) - min(run.log[0].work) <= 16 and sum(run.log[0].work) == 2000


def test_experiments_cover_all_graphs_and_widths(spark, tmp_path):
    from sparkpaths import experiments as X

    spark.range(3000).write.parquet(f"{tmp_path}/lineitem.parquet")
    spark.range(200).write.parquet(f"{tmp_path}/part.parquet")
    rows = X.density(spark, str(tmp_path)).collect()
    assert {(r["graph"], r["mode"]) for r in rows} == {(f"{k}_c{c}", m) for k in ("random", "skewed") for c in (4, 8, 16, 32, 64, 128) for m in ("static", "dynamic")}
    assert max(r["arcs"] for r in rows) > 5900  # both directions of nearly all of the 3,000 rows
    got = {(r["graph"], r["delta"]) for r in X.delta_sweep(spark, str(tmp_path)).collect()}
    assert got == {(g, float(d)) for g in ("random_dense", "random_sparse", "skewed_sparse", "grid_square") for d in (10, 50, 100, 300, 600, 2000)}


def every_shortest_path(edges, s):
    """All shortest paths from s, by node, found by trying every simple path."""
    near = {}
    for a, b, w in edges:
        near.setdefault(a, []).append((b, w))
        near.setdefault(b, []).append((a, w))
    best, todo = {}, [((s,), 0)]
    while todo:
        path, d = todo.pop()
        known = best.setdefault(path[-1], (d, []))
        if d < known[0]:
            best[path[-1]] = (d, [path])
        elif d == known[0]:
            known[1].append(path)
        todo += [((*path, v), d + w) for v, w in near[path[-1]] if v not in path]
    return {v: paths for v, (_, paths) in best.items()}


@pytest.mark.parametrize("edges", [EDGES, [(0, 1, 1), (0, 2, 1), (1, 3, 1), (2, 3, 1), (3, 4, 2), (1, 4, 3), (2, 5, 4), (4, 5, 1)]])
def test_betweenness_equals_counted_paths(spark, edges):
    arcs = tables.symmetrise(spark.createDataFrame(edges, "src long, dst long, w long"))
    sources = [0, 3]
    wanted = dict.fromkeys({v for a, b, _ in edges for v in (a, b)}, 0.0)
    for s in sources:
        for paths in every_shortest_path(edges, s).values():
            for path in paths:
                for v in path[1:-1]:
                    wanted[v] += 1 / len(paths)
    got = {r["id"]: r["betweenness"] for r in results.betweenness(arcs, sources).collect()}
    assert {v: got.get(v, 0.0) for v in wanted} == pytest.approx(wanted)


def test_customers_near_solve_one_graph_once(spark, monkeypatch):
    from sparkpaths import relational

    calls, run = [], engine.run_delta
    monkeypatch.setattr(relational.engine, "run_delta", lambda *a, **k: calls.append(k.get("max_dist")) or run(*a, **k))
    sf = "/root/testdata/sf0.001"
    near, far = (relational._customers(k)(spark, sf) for k in ("left_semi", "left_anti"))
    assert calls == [20, 20]
    dist = {r["id"]: r["dist"] for r in run(relational.tables.customer_part(spark, sf), [0], 25, engine.DYNAMIC).distances.collect()}
    within = {i // 2 for i, d in dist.items() if i % 2 == 0 and d is not None and d <= 20}
    keys = {r[0] for r in spark.read.parquet(f"{sf}/customer.parquet").select("c_custkey").collect()}
    assert {r[0] for r in near.collect()} == keys & within and {r[0] for r in far.collect()} == keys - within


def test_replay_in_blocks_counts_the_same(monkeypatch):
    import numpy as np

    from sparkpaths.operators import kernel

    rng = np.random.default_rng(5)
    src, dst, w = rng.integers(0, 60, 900), rng.integers(0, 60, 900), rng.integers(1, 50, 900)
    g = kernel.Graph.of(src, dst, w)
    order = np.lexsort((dst, src))
    assert (g.ids == np.unique(np.concatenate([src, dst]))).all() and (g.ids[g.dst] == dst[order]).all() and (g.w == w[order]).all()
    whole = kernel.solve(g, int(g.ids[0]), 10.0, parts=3)
    sizes, once = [], kernel.replay
    monkeypatch.setattr(kernel, "REPLAYED", 7)
    monkeypatch.setattr(kernel, "replay", lambda *a: sizes.append(len(a[3])) or once(*a))
    parts = kernel.solve(g, int(g.ids[0]), 10.0, parts=3)
    assert (whole[0] == parts[0]).all() and (whole[1] == parts[1]).all()
    assert max(sizes) < 100 < whole[1][:, 5].max()


@pytest.mark.parametrize("block", [7, 50, 1_000_000])
@pytest.mark.parametrize(("nodes", "edges", "top", "delta", "least"), [(60, 300, 50, 10, 0), (60, 900, 50, 1, 0), (500, 700, 1000, 100, 0), (40, 40, 9, 10**6, 0), (50, 400, 100, 2.5, 0), (50, 60, 1000, 10, 2**30), (50, 60, 70000, 100, 0)])
def test_packed_arcs_give_the_same_phases(monkeypatch, block, nodes, edges, top, delta, least):
    """Loops, parallel edges, unreached nodes, distances over 32 bits; requests by sorting and by going through all arcs."""
    import numpy as np

    from sparkpaths.operators import kernel, packed

    monkeypatch.setattr(packed, "BLOCK", block)
    monkeypatch.setattr(packed, "ROOM", 111)
    rng = np.random.default_rng(3)
    a, b, w = rng.integers(5, nodes, edges), rng.integers(5, nodes, edges), rng.integers(1, top, edges) + least
    best = {}
    for x, y, z in zip(a.tolist(), b.tolist(), w.tolist(), strict=True):
        if x != y:
            best[x, y] = best[y, x] = min(best.get((x, y), z), z)
    g = kernel.Graph.of(*(np.array(c) for c in zip(*[(x, y, z) for (x, y), z in best.items()], strict=True)))
    start = int(np.argmax(np.diff(g.first)))
    owner = rng.integers(0, 3, len(g.ids))
    got = packed.Edges()
    got.add(a[:30].astype(np.uint32), b[:30].astype(np.uint32), w[:30])
    got.add(a[30:], b[30:], w[30:])
    p = packed.Packed.of(got.chunks())
    assert (p.ids == g.ids).all() and (p.first == g.first).all()
    wanted, found = kernel.solve(g, int(g.ids[start]), float(delta), owner, 3), packed.solve(p, start, float(delta), owner, 3)
    assert (wanted[0] == found[0]).all() and (wanted[1] == found[1]).all()


def test_drawn_edges_are_those_of_spark(spark, tmp_path):
    """One draw for all graphs gives the arcs that Spark's own hashes give for each."""
    import numpy as np

    from sparkpaths import experiments as X

    sf, names = str(tmp_path), ("random_sparse", "skewed_c4", "skewed_c32", "skewed_sparse_power", "skewed_dense_mirror")
    spark.range(1234).repartition(3).write.parquet(f"{sf}/lineitem.parquet")
    edges = {i: {} for i in range(len(names))}
    for r in X.packs_of(names, spark, sf).collect():
        for a, b, w in zip(*(np.frombuffer(r[c], np.uint32).tolist() for c in "abw"), strict=True):
            if a != b:
                edges[r["lane"]][a, b] = edges[r["lane"]][b, a] = min(edges[r["lane"]].get((a, b), w), w)
    for i, name in enumerate(names):
        assert edges[i] == {(r["src"], r["dst"]): r["w"] for r in X.generated(name, spark, sf).collect()}


def test_experiments_draw_and_solve_once(spark, tmp_path, monkeypatch):
    """The summaries read a graph's phases many times: its edges are drawn and its phases walked once for all, whatever the number of arcs."""
    from sparkpaths import experiments as X

    sf = str(tmp_path)
    spark.range(3000).write.parquet(f"{sf}/lineitem.parquet")
    spark.range(200).selectExpr("id AS p_partkey").write.parquet(f"{sf}/part.parquet")
    monkeypatch.setattr(X.sweep, "LOCAL_ARCS", 10)
    drawn, draw = [], X.draws.drawn
    monkeypatch.setattr(X.draws, "drawn", lambda *a, **k: drawn.append(len(a[1])) or draw(*a, **k))
    for query, graphs in ((X.density, 12), (X.time_model, 12), (X.parallelism, 4)):
        rows = query(spark, sf)
        assert "MapInArrow" not in rows._jdf.queryExecution().executedPlan().toString() and rows.count() > 5
        assert drawn.pop() == graphs and not drawn


@pytest.mark.parametrize("direct", [0, 2**27])
@pytest.mark.parametrize(("block", "nodes", "edges", "top"), [(7, 40, 150, 9), (50, 500, 700, 70000), (1_000_000, 60, 900, 50), (3, 4, 5, 3)])
def test_packed_dijkstra_settles_like_the_kernel(monkeypatch, direct, block, nodes, edges, top):
    """Arcs in one direction, loops, parallel arcs, unreached nodes and nodes without arcs of their own; ids by a table and by search."""
    import numpy as np

    from sparkpaths.operators import kernel, packed

    for name, value in (("BLOCK", block), ("ROOM", 30), ("DIRECT", direct)):
        monkeypatch.setattr(packed, name, value)
    rng = np.random.default_rng(nodes)
    names = np.sort(rng.choice(10**6, nodes, replace=False))
    src, dst, w = rng.choice(names, edges), rng.choice(names, edges), rng.integers(1, top, edges)
    ids, weights = int(max(src.max(), dst.max())).bit_length(), int(w.max()).bit_length()
    p = packed.Packed.directed((src << ids + weights | dst << weights | w).astype(np.uint64), ids, weights)
    g = kernel.Graph.of(src, dst, w)
    assert (p.ids == g.ids).all()
    for start in range(0, len(g.ids), 7):
        wanted, found = kernel.solve(g, int(g.ids[start]), 0.0, split=False)[0], packed.dijkstra(p, start)
        reached = wanted < np.iinfo(np.int64).max // 4
        assert (found[reached] == wanted[reached]).all() and (found[~reached] == np.iinfo(np.int64).max).all()


def test_dijkstra_of_a_large_graph_needs_no_round_for_each_distance(spark, arcs, monkeypatch):
    """Above the limit of lists, whole numbers are packed; other arcs, and more than a task holds, are still settled in rounds."""
    far = spark.createDataFrame([(7, 8, 1), (6, 6, 4)], "src long, dst long, w long")  # not reached: a pair, and a loop
    doubles, negative = arcs.withColumn("w", arcs.w / 2), arcs.selectExpr("src - 3 AS src", "dst - 3 AS dst", "w")
    wide = arcs.selectExpr("src + 4294967296 AS src", "dst + 4294967296 AS dst", "w")
    assert dist(baselines.dijkstra_local(arcs, [0], limit=0, packed_limit=0)) == DIST
    assert dist(baselines.dijkstra_local(doubles, [0], limit=0)) == {i: d / 2 for i, d in DIST.items()}
    assert dist(baselines.dijkstra_local(negative, [-3], limit=0)) == {i - 3: d for i, d in DIST.items()}
    assert dist(baselines.dijkstra_local(wide, [2**32], limit=0)) == {i + 2**32: d for i, d in DIST.items()}

    def no_rounds(*args, **kwargs):
        raise AssertionError("rounds")

    monkeypatch.setattr(baselines, "run_delta", no_rounds)
    monkeypatch.setattr(baselines, "OUT_ROWS", 2)
    both = arcs.unionByName(far)
    rows = baselines.dijkstra_local(both, [0, 7], limit=0)
    assert rows.dtypes == baselines.dijkstra_local(both, [0, 7]).dtypes
    assert {(r["sid"], r["id"]): r["dist"] for r in rows.collect()} == {(r["sid"], r["id"]): r["dist"] for r in baselines.dijkstra_local(both, [0, 7]).collect()}
    assert dist(rows.where("sid = 0")) == DIST | {6: None, 7: None, 8: None}
    with pytest.raises(ValueError):
        baselines.dijkstra_local(arcs, [77], limit=0)
