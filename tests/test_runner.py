"""The block runner: failures are raised, quiet blocks are not read, states are found again; and the programming model."""

import math
import random

import pytest
from pyspark.sql import functions as F

from lockgraph.plans import components, fixpoint, lockstep, partition, schedule

EDGES = "src long, dst long"


def rows(df):
    return {tuple(r) for r in df.collect()}


def random_graph(spark, n=60, e=70, seed=3):
    rng = random.Random(seed)
    raw = list({(rng.randrange(n), rng.randrange(n)) for _ in range(e)})
    return spark.createDataFrame([(a, b) for a, b in raw if a != b], EDGES)


class Failing(fixpoint.Components):
    """Fails on one block, in whatever wave it runs."""

    def seed_step(self, blocks):
        return super().seed_step(blocks.filter(F.when(F.col("block") == 2, F.raise_error("block 2 is broken")).otherwise(True)))


@pytest.mark.parametrize("flags", [{}, {"concurrent": 2}, {"prefetch": True, "memory_budget": 600}])
def test_a_wave_that_fails_fails_the_run(spark, flags):
    blocks = partition.edge_cut(random_graph(spark), 5)
    with pytest.raises(Exception, match="block 2 is broken"):
        fixpoint.run_blocks(Failing(), blocks, **flags)


def test_groupings_change_no_answer_and_shared_needs_no_more_rounds(spark):
    """A path cut into 16 blocks, three to a group: neighbours together leave fewer groups in a row than strangers do."""
    m, n = 16, 64
    blocks = spark.createDataFrame([(i, i + 1, i * m // n) for i in range(n)], "src long, dst long, block int")
    rounds, border = {}, {}
    for policy in ("shared", "rand", "static"):
        metrics = fixpoint.RunMetrics()
        got = fixpoint.run_blocks(fixpoint.Components(), blocks, policy=policy, memory_budget=12 * fixpoint.EDGE_BYTES, metrics=metrics)
        assert {r[1] for r in rows(got)} == {0}
        rounds[policy], border[policy] = len(metrics.rounds), metrics.rounds[0]["changed"]
        assert metrics.rounds[0]["active_blocks"] == (16 if policy == "static" else 6)
    assert rounds["shared"] <= rounds["static"] <= 3 + math.ceil(math.log2(m)), rounds
    assert border["shared"] <= border["rand"]


def test_quiet_blocks_are_not_read(spark):
    """Two blocks that meet and two that meet nobody: the rounds after the first read the two alone."""
    blocks = spark.createDataFrame([(1, 4, 0), (4, 2, 0), (4, 9, 1), (9, 8, 1), (20, 21, 2), (30, 31, 3)], "src long, dst long, block int")
    for program in (fixpoint.Components(), fixpoint.ShortestPaths(1)):
        metrics = fixpoint.RunMetrics()
        fixpoint.run_blocks(program, blocks.withColumn("weight", F.lit(1).cast("long")), metrics=metrics)
        assert metrics.rounds[0]["active_blocks"] == 4 and all(0 < r["active_blocks"] <= 2 for r in metrics.rounds[1:])
        assert all(r["bytes_read"] < metrics.rounds[0]["bytes_read"] for r in metrics.rounds[1:])


def test_only_the_folders_of_active_blocks_are_scanned(spark, tmp_path):
    store = fixpoint.StateStore(spark, f"file://{tmp_path}/states")
    state = lambda ids, v: spark.createDataFrame([(b, v, True) for b in ids], "block int, value long, changed boolean")
    assert sorted(store.put(state([0, 1, 2], 1))) == [0, 1, 2]
    store.commit(0, {})
    store.put(state([1], 2))
    store.commit(1, {})
    assert rows(store.read().select("block", "value")) == {(0, 1), (1, 2), (2, 1)}
    files = store.read([1]).inputFiles()
    assert files and all("in_block=1" in f and "/s00002/" in f for f in files)
    assert not (tmp_path / "states/s00001/in_block=1").exists()  # what a round replaced is gone


def test_a_run_goes_on_from_its_last_commit(spark, tmp_path):
    m, n = 8, 40
    blocks = spark.createDataFrame([(i, i + 1, i * m // n) for i in range(n)], "src long, dst long, block int")
    for program in (lambda: fixpoint.Components(), lambda: fixpoint.ShortestPaths(0)):
        path = f"file://{tmp_path}/{program().__class__.__name__}"
        weighted = blocks.withColumn("weight", F.lit(2).cast("long"))
        with pytest.raises(RuntimeError):
            fixpoint.run_blocks(program(), weighted, most_rounds=1, state_path=path)
        metrics, whole = fixpoint.RunMetrics(), fixpoint.RunMetrics()
        got = rows(fixpoint.run_blocks(program(), weighted, state_path=path, metrics=metrics))
        assert got == rows(fixpoint.run_blocks(program(), weighted, metrics=whole))
        assert len(metrics.rounds) == len(whole.rounds) - 2  # the seed and one round were there


@pytest.mark.parametrize("seed", range(4))
def test_increments_end_where_the_batch_ends(spark, seed):
    """Blocks and rounds over any cut are the whole graph at once: an increment is worth a new batch."""
    edges = random_graph(spark, seed=seed)
    for cut in (partition.edge_cut(edges, 6), partition.grid_cut(edges, 2, 3), partition.degree_cut(edges, 4)):
        assert rows(fixpoint.run_blocks(fixpoint.Components(), cut)) == rows(components.component_labels(edges))


def test_modes_of_the_programming_model(spark):
    edges = random_graph(spark, seed=9)
    want = rows(components.component_labels(edges))
    program = lockstep.ComponentsProgram()
    assert rows(lockstep.run(program, edges, "memory")) == rows(lockstep.run(program, edges, "blocks")) == want
    for room in (1, 1 << 30):  # nothing fits, all fits
        assert rows(lockstep.run(program, edges, memory_bytes=room)) == want
    assert fixpoint.choose_mode(100, 4800) == "memory" and fixpoint.choose_mode(101, 4800) == "blocks"
    weighted = edges.withColumn("weight", (F.col("src") + 1))
    first = edges.agg(F.min("src")).first()[0]
    assert rows(lockstep.run(lockstep.DistancesProgram(first), weighted, "memory")) == rows(lockstep.run(lockstep.DistancesProgram(first), weighted, "blocks"))


def test_reads_come_before_writes_and_rules_settle(spark):
    graph = lockstep.Lockstep(spark.createDataFrame([(1, 2), (2, 3), (3, 1)], EDGES))
    graph.declare(vertex={"v": F.col("id"), "p": F.col("id") % 3 + 1})
    graph.vertex_lockstep({"v": F.col("next")}, reads={"next": ("v", "p")})
    assert rows(graph.state.select("id", "v")) == {(1, 2), (2, 3), (3, 1)}  # a swap of all, none overwritten
    star = lockstep.Lockstep(spark.createDataFrame([(i, 9) for i in (3, 1, 2)], EDGES))
    none = F.lit(None).cast("long")
    star.declare(vertex={r: none for r in ("min", "max", "sum", "arbitrary", "first")})
    for rule in ("min", "max", "sum", "arbitrary", "first"):
        assert star.edge_lockstep(rule, F.col("dst"), F.col("src") * 10, rule) == 1
    assert rows(star.state.filter("id = 9").select("min", "max", "sum", "arbitrary", "first")) == {(10, 30, 60, 10, 10)}
    with pytest.raises(Exception, match="have to agree"):
        star.edge_lockstep("min", F.col("dst"), F.col("src"), "common")


def test_profiler_on_recorded_rounds(spark):
    """Bytes of the rounds of four graphs, half of them learnt from: memory follows from edges and vertices."""
    features, memory = [], []
    for seed, n in enumerate((30, 60, 90, 120)):
        blocks = partition.edge_cut(random_graph(spark, n, 2 * n, seed), 4)
        for r in partition.estimate_memory(blocks).collect():
            features.append([r["edges"], r["vertices"]])
            memory.append(r["bytes"])
    bound = [e > 25 for e, _ in features]
    profiler = schedule.Profiler().fit(features[::2], bound[::2], memory[::2])
    kinds, sizes = profiler.predict(features[1::2])
    assert sum(a == b for a, b in zip(kinds, bound[1::2])) >= 0.8 * len(kinds)
    assert all(abs(a - b) < 1 for a, b in zip(sizes, memory[1::2]))
