"""Hand-made graphs against sequential yardsticks."""

import hashlib
import math
import random

import pytest
from pyspark.sql import functions as F

from lockgraph import queries_models
from lockgraph.plans import baselines, coloring, components, fixpoint, forest, partition, paths, patterns, rank, walk
from lockgraph.sources.graphs import symmetric

EDGES = "src long, dst long"
SHAPES = {
    "empty": [],
    "self_loop": [(1, 1)],
    "two_triangles": [(1, 2), (2, 3), (3, 1), (10, 11), (11, 12), (12, 10)],
    "star": [(0, i) for i in range(1, 9)],
    "clique": [(i, j) for i in range(5) for j in range(i)],
    "path": [(i, i + 1) for i in range(32)],
    "repeated": [(1, 2), (2, 1), (1, 2), (3, 4)],
}


def union_find(edges):
    parent = {}

    def find(v):
        parent.setdefault(v, v)
        while parent[v] != v:
            v = parent[v]
        return v

    for a, b in edges:
        if a != b:
            ra, rb = find(a), find(b)
            parent[max(ra, rb)] = min(ra, rb)
    return {v: find(v) for v in list(parent)}


def rows(df):
    return {tuple(r) for r in df.collect()}


@pytest.mark.parametrize("shape", SHAPES)
def test_components_of_shapes(spark, shape):
    got = dict(rows(components.component_labels(spark.createDataFrame(SHAPES[shape], EDGES))))
    assert got == union_find(SHAPES[shape])


def test_components_do_not_depend_on_ids(spark):
    rng = random.Random(1)
    edges = [(rng.randrange(60), rng.randrange(60)) for _ in range(45)]
    names = list(range(60))
    rng.shuffle(names)
    renamed = [(names[a] * 7 - 200, names[b] * 7 - 200) for a, b in edges]
    assert dict(rows(components.component_labels(spark.createDataFrame(renamed, EDGES)))) == union_find(renamed)


def test_block_mode_meets_at_a_cut_vertex(spark):
    """Two blocks share vertex 4; the first exchange carries the smaller label over."""
    blocks = spark.createDataFrame([(1, 4, 0), (4, 2, 0), (4, 9, 1), (9, 8, 1)], "src long, dst long, block int")
    metrics = fixpoint.RunMetrics()
    got = dict(rows(fixpoint.run_blocks(fixpoint.Components(), blocks, metrics=metrics)))
    assert got == {1: 1, 2: 1, 4: 1, 8: 1, 9: 1}
    assert len(metrics.rounds) == 3  # seed, one exchange, quiet
    assert rows(fixpoint.border_of(blocks).select("id")) == {(4,)}


def test_rounds_are_logarithmic_on_a_cut_path(spark):
    m, n = 16, 64
    blocks = spark.createDataFrame([(i, i + 1, i * m // n) for i in range(n)], "src long, dst long, block int")
    metrics, flood = fixpoint.RunMetrics(), fixpoint.RunMetrics()
    got = fixpoint.run_blocks(fixpoint.Components(), blocks, metrics=metrics)
    assert {r[1] for r in rows(got)} == {0}
    assert len(metrics.rounds) <= 3 + math.ceil(math.log2(m)) < m
    baselines.min_label_wcc(blocks.filter("src < 16").select("src", "dst"), metrics=flood).count()
    assert len(flood.rounds) >= 16  # flooding takes the diameter


def test_shortest_paths_agree_in_all_models(spark):
    rng = random.Random(2)
    raw = {(rng.randrange(25), rng.randrange(25)): rng.randrange(1, 30) for _ in range(90)}
    edges = spark.createDataFrame([(a, b, w) for (a, b), w in raw.items()], "src long, dst long, weight long")
    dist = {0: 0}
    for _ in range(25):
        for (a, b), w in raw.items():
            if a in dist and dist[a] + w < dist.get(b, 1 << 60):
                dist[b] = dist[a] + w
    source = spark.createDataFrame([(0,)], "id long")
    assert dict(rows(paths.sssp(edges, source).select("id", "dist"))) == dist
    assert dict(rows(paths.sssp(edges, source, bucket=10).select("id", "dist"))) == dist
    for one_hop in (False, True):
        blocks = partition.edge_cut(edges, 3)
        assert dict(rows(fixpoint.run_blocks(fixpoint.ShortestPaths(0, one_hop), blocks).select("id", "dist"))) == dist
    for model in baselines.MODELS:
        assert dict(rows(baselines.sssp_by_messages(edges, 0, model))) == dist
    far = max(dist, key=dist.get)
    steps = paths.route(edges, 0, far).orderBy("step").collect()
    assert steps[0]["id"] == 0 and steps[-1]["dist"] == dist[far]
    assert all(b["dist"] - a["dist"] == raw[a["id"], b["id"]] for a, b in zip(steps, steps[1:]))


def test_colouring_is_greedy_in_priority_order(spark):
    rng = random.Random(3)
    edges = {tuple(sorted(rng.sample(range(20), 2))) for _ in range(60)}
    around = {}
    for a, b in edges:
        around.setdefault(a, set()).add(b)
        around.setdefault(b, set()).add(a)
    want = {}
    for v in sorted(around, key=lambda v: (-len(around[v]), int(hashlib.md5(str(v).encode()).hexdigest()[:8], 16), v)):
        taken = {want[u] for u in around[v] if u in want}
        want[v] = next(c for c in range(99) if c not in taken)
    df = spark.createDataFrame(list(edges), EDGES)
    assert dict(rows(coloring.color(df))) == want
    guess = dict(rows(coloring.color_speculative(df)))
    assert all(guess[a] != guess[b] for a, b in edges) and max(guess.values()) <= max(map(len, around.values()))


def test_forest_with_ties(spark):
    rng = random.Random(4)
    raw = {tuple(sorted(rng.sample(range(18), 2))): rng.randrange(1, 5) for _ in range(50)}
    parent, want = {v: v for v in range(18)}, set()

    def find(v):
        while parent[v] != v:
            v = parent[v]
        return v

    for (a, b), w in sorted(raw.items(), key=lambda x: (x[1], x[0])):
        if find(a) != find(b):
            parent[find(a)] = find(b)
            want.add((a, b, w))
    edges = spark.createDataFrame([(a, b, w) for (a, b), w in raw.items()], "src long, dst long, weight long")
    assert rows(forest.msf(edges)) == want
    assert rows(fixpoint.forest_by_blocks(partition.grid_cut(edges, 2, 2))) == want


def test_rank_keeps_its_mass(spark):
    edges = spark.createDataFrame([(1, 2), (2, 3), (3, 1), (1, 3)], EDGES)
    fixed = rank.pagerank(edges, iterations=10)
    assert abs(fixed.agg(F.sum("rank")).first()[0] - rank.SCALE) < 1000
    exact = dict(rows(rank.pagerank_double(edges, iterations=25)))
    pushed = dict(rows(rank.pagerank_push(edges, least=1e-4)))
    assert all(abs(exact[v] - pushed[v]) < 0.01 for v in exact)
    stopped = rank.pagerank_double(edges, iterations=500, tolerance=1e-3)
    assert all(abs(exact[v] - r) < 0.02 for v, r in stopped.collect())
    sink = spark.createDataFrame([(1, 2), (1, 3)], EDGES)
    assert abs(rank.pagerank_double(sink, dangling=True).agg(F.sum("rank")).first()[0] - 1) < 1e-9


def test_push_ranks_whatever_the_number_of_vertices(spark):
    edges = spark.createDataFrame([(v, v // 2) for v in range(1, 200)], EDGES)
    exact = dict(rows(rank.pagerank_double(edges, iterations=60)))
    pushed = dict(rows(rank.pagerank_push(edges, least=0.01)))  # below 0.15 / 200, what each starts with
    assert len(pushed) == 200 and all(abs(exact[v] - pushed[v]) < 0.1 * exact[v] for v in exact)
    with pytest.raises(RuntimeError):
        rank.pagerank_push(edges, most_rounds=2)


def test_a_bound_on_rounds_is_no_answer(spark):
    chain = spark.createDataFrame([(v, v + 1, 1) for v in range(8)], "src long, dst long, weight long")
    blocks = partition.edge_cut(chain, 2)
    got = fixpoint.run_blocks(fixpoint.ShortestPaths(0, one_hop=True), blocks)
    assert dict(rows(got.select("id", "dist"))) == {v: v for v in range(9)}
    with pytest.raises(RuntimeError):
        fixpoint.run_blocks(fixpoint.ShortestPaths(0, one_hop=True), blocks, most_rounds=2)
    with pytest.raises(RuntimeError):
        baselines.min_label_wcc(chain, most_rounds=2)
    with pytest.raises(RuntimeError):
        partition.bfs_branches(chain, root=0, most_levels=3)


def test_the_grid_reads_all_and_demand_reads_what_changed(spark):
    rng = random.Random(8)
    edges = spark.createDataFrame([(rng.randrange(30), rng.randrange(30), rng.randrange(1, 9)) for _ in range(60)], "src long, dst long, weight long")
    grid, demand = fixpoint.RunMetrics(), fixpoint.RunMetrics()
    got = rows(baselines.sssp_by_messages(edges, 0, "grid", grid))
    assert got == rows(baselines.sssp_by_messages(edges, 0, "demand", demand))
    assert all(r["active_blocks"] == 4 and r["edges_read"] == 60 for r in grid.rounds)
    assert len(demand.rounds) == len(grid.rounds) and demand.total("edges_read") < grid.total("edges_read")


def test_walkers_follow_edges(spark):
    edges = spark.createDataFrame([(0, 1), (1, 2), (1, 3), (2, 0)], EDGES)
    at = {(w, s): p for w, s, p in walk.random_walk(edges).collect()}
    out = {0: {1}, 1: {2, 3}, 2: {0}, 3: {3}}
    assert all(at[w, s + 1] in out[at[w, s]] for w in range(4) for s in range(5))


def test_counts_on_a_clique(spark):
    df = spark.createDataFrame([(i, j) for i in range(5) for j in range(5) if i != j], EDGES)
    assert patterns.triangles(df).count() == 10
    assert patterns.count_wedges(df).first()["wedges"] == 30
    assert patterns.count_paths(df, 3).first()["paths"] == 5 * 4**3
    assert patterns.count_simple_paths(df, 3).first()["paths"] == 5 * 4 * 3 * 2
    assert patterns.count_stars(df, 4).first()["stars"] == 5
    assert patterns.count_star_embeddings(df, 3).first()["embeddings"] == 5 * 4


@pytest.mark.parametrize(("name", "local_edges"), [("edges", 0), ("edges", 1000), ("star_of_paths", 0), ("star_of_paths", 1000)])
def test_partitioner_keeps_every_edge_once(spark, name, local_edges):
    rng = random.Random(5)
    raw = {(rng.randrange(40), rng.randrange(40)) for _ in range(80)} if name == "edges" else {(0, 100 * a + 1) for a in range(1, 6)} | {(100 * a + i, 100 * a + i + 1) for a in range(1, 6) for i in range(1, 6)}
    df = spark.createDataFrame(list(raw), EDGES)
    parts = partition.branch_decompose(df, 10, local_edges=local_edges)
    assert sorted((r["src"], r["dst"]) for r in parts.collect()) == sorted(raw)
    if name == "star_of_paths":
        assert parts.select("part").distinct().count() == 5  # a branch per path
    merged = partition.merge_small(parts, 15)
    moved = partition.redistribute(merged, 1)
    assert sorted((r["src"], r["dst"]) for r in moved.collect()) == sorted(raw)
    copies = lambda b: partition.partition_quality(b).first()["copies"]
    assert copies(moved) <= copies(merged)
    fresh = spark.createDataFrame([(1, 2), (777, 778)], EDGES)
    assert partition.assign_new_edges(moved, fresh).filter("block IS NULL").count() == 0


def test_symmetric_and_hybrid_flags_do_not_change_answers(spark):
    df = symmetric(spark.createDataFrame(SHAPES["path"], EDGES))
    blocks = partition.one_d_cut(df, 4)
    want = rows(fixpoint.run_blocks(fixpoint.Components(), blocks))
    assert rows(fixpoint.run_blocks(fixpoint.Components(), blocks, concurrent=2, persist_updates=True)) == want
    assert rows(fixpoint.run_blocks(fixpoint.Components(), blocks, groups={0: 0, 1: 0, 2: 1, 3: 1})) == want


def path_of(n):
    return [(i, i + 1) for i in range(n)]


def test_rounds_of_colouring_are_logarithmic_on_a_path(spark):
    df = spark.createDataFrame(path_of(256), EDGES)
    for run in (coloring.color, coloring.color_speculative):
        trace = paths.Relaxations()
        got = dict(rows(run(df, trace)))
        assert len(trace.improved) <= 20 and max(got.values()) <= 2
        assert all(got[a] != got[b] for a, b in path_of(256))


def test_programs_agree_in_blocks_and_on_messages(spark):
    rng = random.Random(12)
    raw = {(rng.randrange(40), rng.randrange(40)): rng.randrange(1, 6) for _ in range(110)}
    edges = spark.createDataFrame([(a, b, w) for (a, b), w in raw.items()], "src long, dst long, weight long")
    wanted = {
        "color": rows(coloring.color(edges)), "forest": rows(forest.msf(edges)), "walk": rows(walk.random_walk(edges)), "rank": rows(rank.pagerank(edges)),
        "wcc": rows(components.component_labels(edges)),
    }
    assert rows(coloring.color_by_blocks(edges, 3)) == wanted["color"]
    for one_hop in (False, True):
        assert rows(walk.walk_by_blocks(edges, 3, one_hop=one_hop, most_walkers=5)) == wanted["walk"]
    assert rows(fixpoint.forest_by_blocks(partition.grid_cut(edges, 2, 2), contraction=False)) == wanted["forest"]
    loops = wanted["wcc"] | {(a, a) for a, b in raw if a == b and a not in dict(wanted["wcc"])}
    assert rows(fixpoint.run_blocks(fixpoint.Labels(), partition.edge_cut(symmetric(edges), 3))) <= loops
    for model in baselines.MODELS:
        assert rows(baselines.color_by_messages(edges, model)) == wanted["color"]
        assert rows(baselines.msf_by_messages(edges, model)) == wanted["forest"]
        assert rows(baselines.walk_by_messages(edges, model)) == wanted["walk"]
        assert rows(baselines.pagerank_by_messages(edges, model)) == wanted["rank"]


def test_walks_past_a_hub(spark):
    raw = [(0, i, i) for i in range(1, 400)] + [(i, 0, 1) for i in range(1, 400, 2)]
    edges = spark.createDataFrame(raw, "src long, dst long, weight long")
    at = {(w, s): p for w, s, p in walk.weighted_walk(edges).collect()}
    out = {}
    for a, b, w in sorted(raw):
        out.setdefault(a, []).append((b, w))
    for (w, s), p in at.items():
        if s:
            before = at[w, s - 1]
            if before not in out:
                assert p == before
                continue
            drawn = int(hashlib.md5(f"42|{w}|{s}".encode()).hexdigest()[:8], 16) % sum(x for _, x in out[before])
            for to, x in out[before]:
                drawn -= x
                if drawn < 0:
                    break
            assert p == to


def test_local_and_table_cuts_are_the_same(spark):
    rng = random.Random(21)
    raw = list({(rng.randrange(60), rng.randrange(60)) for _ in range(150)}) + [(100 + i, 101 + i) for i in range(40)]
    df = spark.createDataFrame(raw, EDGES)
    groups = []
    for local_edges in (0, 10_000):
        by = {}
        for r in partition.branch_decompose(df, 12, local_edges=local_edges).collect():
            by.setdefault(r["part"], set()).add((r["src"], r["dst"]))
        assert max(map(len, by.values())) <= 12
        groups.append({frozenset(v) for v in by.values()})
    assert groups[0] == groups[1]


def test_blocks_stay_within_the_budget(spark):
    rng = random.Random(22)
    raw = list({(rng.randrange(200), rng.randrange(200)) for _ in range(600)} | {(0, i) for i in range(200)})
    df = spark.createDataFrame(raw, EDGES)
    blocks = partition.speculative_partition(df, 60, passes=2)
    assert sorted((r["src"], r["dst"]) for r in blocks.collect()) == sorted(raw)
    assert blocks.groupBy("block").count().agg(F.max("count")).first()[0] <= 60
    hub, sizes = fixpoint.within_budget(partition.edge_cut(df, 2), 50 * fixpoint.EDGE_BYTES)
    assert max(sizes.values()) <= 50 and sum(sizes.values()) == len(raw) == hub.distinct().count()
    assert rows(fixpoint.run_blocks(fixpoint.Components(), partition.edge_cut(df, 2), block_bytes=50 * fixpoint.EDGE_BYTES)) == rows(components.component_labels(df.unionByName(df.filter("src = dst"))))


def test_route_mean_distance_and_sample(spark):
    chain = spark.createDataFrame([(i, i + 1, 1) for i in range(37)] + [(37, 0, 100)], "src long, dst long, weight long")
    assert [tuple(r) for r in paths.route(chain, 0, 37).orderBy("step").collect()] == [(i, i, i) for i in range(38)]
    assert paths.route(chain, 0, 999).count() == 0
    ring = spark.createDataFrame([(i, (i + 1) % 8) for i in range(8)], EDGES)
    assert paths.mean_distance(ring, samples=3).first()["mean"] == 4.0
    assert rows(paths.bfs_sample(ring, 0, 3)) == {(0, 1), (1, 2)}


def greedy_colors(pairs):
    """By brute force: in order of degree, hash and id, the smallest colour that no neighbour has."""
    around = {}
    for a, b in pairs:
        around.setdefault(a, set()).add(b)
        around.setdefault(b, set()).add(a)
    want = {}
    for v in sorted(around, key=lambda v: (-len(around[v]), int(hashlib.md5(str(v).encode()).hexdigest()[:8], 16), v)):
        taken = {want[u] for u in around[v] if u in want}
        want[v] = next(c for c in range(len(around)) if c not in taken)
    return want


@pytest.mark.parametrize("n, most, rounds", [(1, None, 1), (5, 1, 5), (6, 40, None), (90, 1, None)])
def test_colouring_by_bands_is_greedy_in_as_many_rounds_as_bands(spark, n, most, rounds):
    rng = random.Random(n)
    hub = {(0, v) for v in range(1, 60)}  # holds bands of its own
    pairs = {tuple(sorted(rng.sample(range(40), 2))) for _ in range(300)} | hub | {(100, 101)}
    turned = [(b, a) if (a + b) % 2 else (a, b) for a, b in pairs]
    trace = paths.Relaxations()
    got = coloring.color_by_bands(spark.createDataFrame(turned, EDGES), n, trace, most)
    assert got.dtypes == [("id", "bigint"), ("color", "int")]
    assert sorted(rows(got)) == sorted(greedy_colors(pairs).items()) and got.count() == len(dict(rows(got)))
    assert len(trace.improved) <= n and (rounds is None or len(trace.improved) == rounds)


def test_colouring_by_bands_without_edges(spark):
    assert rows(coloring.color_by_bands(spark.createDataFrame([], EDGES), 3)) == set()


def test_bands_are_joined_while_their_inner_edges_are_few():
    inner = {(b, a): 2 for b in range(6) for a in range(b + 1)}
    assert coloring.runs_of_bands(inner, 6, 6) == [(0, 1), (2, 3), (4, 5)]
    assert coloring.runs_of_bands(inner, 6, 1) == [(b, b) for b in range(6)]
    assert coloring.runs_of_bands({}, 200, 1) == [(b, min(b + coloring.REACH, 200) - 1) for b in range(0, 200, coloring.REACH)]


def test_jobs_of_copurchase_colours_do_not_grow_with_the_longest_wait(spark, tmp_path, monkeypatch):
    """60 parts of one order wait for each other in a row; six blocks heard of them one by one."""
    lines = [(1, p) for p in range(60)] + [(2, p) for p in range(30, 90, 7)] + [(1, 5), (3, 88)]
    spark.createDataFrame(lines, "l_orderkey long, l_partkey long").write.parquet(f"{tmp_path}/lineitem.parquet")
    monkeypatch.setattr(fixpoint, "block_count", lambda count: 6)
    jobs = spark.sparkContext._jsc.sc().dagScheduler().numTotalJobs
    before = jobs()
    got = dict(rows(queries_models.QUERIES["q_color_copurchase"](spark, str(tmp_path))))
    assert jobs() - before < 120
    by_order = {}
    for order, part in lines:
        by_order.setdefault(order, set()).add((3 << 40) + part)
    assert got == greedy_colors({(a, b) for parts in by_order.values() for a in parts for b in parts if a < b})
