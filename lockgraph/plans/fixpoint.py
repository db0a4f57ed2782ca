"""Block mode: a batch step on every block, then incremental rounds until quiet.

A program gives its steps and a merge; cutting, grouping, exchange, skipping of
quiet blocks, persistence, resuming and termination are the runner's.  Updates
of a round are visible in the next one only.

Edges and state lie in a folder per block.  A round reads the folders of the
blocks that have to hear of a changed cell and writes those blocks' state anew;
the others are not read.  What is exchanged is a value per border vertex.  The
driver holds a row per block and per pair of blocks that share vertices.
"""

from __future__ import annotations

import json
import math
import threading
import time
from abc import ABC, abstractmethod
from concurrent.futures import ThreadPoolExecutor
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import StructType

from lockgraph.functions.durable import Folder, discard, durable, scratch_path
from lockgraph.plans import schedule

#: What a block of edges may hold, and what an edge takes there.
BLOCK_BYTES, EDGE_BYTES = 64 << 20, 24


@dataclass
class RunMetrics:
    """A row per round: groups worked on, rows changed, edges and bytes of the folders read, seconds."""

    rounds: list[dict] = field(default_factory=list)

    def note(self, **row) -> None:
        self.rounds.append(row)

    def total(self, name: str) -> float:
        return sum(r.get(name, 0) for r in self.rounds)

    def frame(self, spark) -> DataFrame:
        kinds = {"active_blocks": int, "changed": int, "edges_read": int, "bytes_read": int, "seconds": float}
        rows = [(i, *(kind(r.get(name, 0)) for name, kind in kinds.items())) for i, r in enumerate(self.rounds)]
        return spark.createDataFrame(rows, "round int, active_blocks long, changed long, edges_read long, bytes_read long, seconds double")


class LockstepProgram(ABC):
    """What a user writes.  A state has the columns ``block`` and ``changed`` and any others."""

    #: How values for one cell from several blocks become one.
    merge = staticmethod(F.min)
    #: Do the rounds after the first read edges?
    reads_edges = True

    @abstractmethod
    def seed_step(self, blocks: DataFrame) -> DataFrame:
        """State of each block from its edges."""

    @abstractmethod
    def publish(self, state: DataFrame) -> DataFrame:
        """(id, value): what the changed rows of ``state`` tell other blocks."""

    @abstractmethod
    def subscribers(self, state: DataFrame) -> DataFrame:
        """(id, block): which blocks hear of a cell."""

    @abstractmethod
    def delta_step(self, blocks: DataFrame, state: DataFrame, updates: DataFrame) -> DataFrame:
        """State of the same blocks after the updates (id, value) came in."""

    @abstractmethod
    def assemble(self, state: DataFrame) -> DataFrame:
        """The answer from all states."""

    def asks(self, state: DataFrame) -> DataFrame | None:
        """(id): cells that the changed rows of ``state`` have not followed before; they are told again."""
        return None

    def prepare(self, blocks: DataFrame) -> None:
        """Called once with all blocks, before the first step."""

    def close(self) -> None:
        """Called when the answer is written."""


class StateStore:
    """The newest state of each block, a folder per block and round, and where they are."""

    MANIFEST = "manifest.json"

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.folder = spark, Folder(spark, path)
        self.where: dict[int, str] = {}
        self.schema: StructType | None = None
        self.written = 0
        self._gate = threading.Lock()

    def put(self, state: DataFrame) -> list[int]:
        """Write the state of some blocks beside what they had; the blocks that have rows.  Threads may write at a time."""
        with self._gate:
            self.written += 1
            part = f"{self.folder.path}/s{self.written:05d}"
            self.schema = state.schema
        # The block stays a column: folders of several rounds are read together by name.
        # One task, so one file, a block: a state is no larger than its block's budget.
        state.repartition("block").withColumn("in_block", F.col("block")).write.option("compression", "zstd").partitionBy("in_block").parquet(part)
        found = [int(n.split("=")[1]) for n in Folder(self.spark, part).names() if n.startswith("in_block=")]
        with self._gate:
            self.where |= {b: f"{part}/in_block={b}" for b in found}
        return found

    def read(self, blocks: list[int] | None = None) -> DataFrame:
        paths = [self.where[b] for b in (sorted(self.where) if blocks is None else blocks) if b in self.where]
        if not paths:
            return self.spark.createDataFrame([], self.schema)
        return self.spark.read.schema(self.schema).option("recursiveFileLookup", "true").parquet(*paths)

    def size(self, blocks: list[int]) -> int:
        return sum(Folder(self.spark, self.where[b]).size() for b in blocks if b in self.where)

    def commit(self, done: int, extra: dict) -> None:
        """Name the newest folders, then delete those that a round has replaced."""
        self.folder.write_text(self.MANIFEST, json.dumps({"round": done, "where": self.where, "schema": self.schema.jsonValue(), "written": self.written} | extra))
        for part in self.folder.names():
            if part.startswith("s"):
                kept = {p for p in self.where.values() if f"/{part}/" in p}
                base = f"{self.folder.path}/{part}"
                if not kept:
                    Folder(self.spark, base).delete()
                else:
                    for name in Folder(self.spark, base).names():
                        if name.startswith("in_block=") and f"{base}/{name}" not in kept:
                            Folder(self.spark, f"{base}/{name}").delete()

    def resume(self) -> dict | None:
        """What the last commit noted, if there was one."""
        if self.MANIFEST not in self.folder.names():
            return None
        noted = json.loads(self.folder.read_text(self.MANIFEST))
        self.where = {int(b): p for b, p in noted["where"].items()}
        self.schema, self.written = StructType.fromJson(noted["schema"]), noted["written"]
        return noted


def border_of(blocks: DataFrame) -> DataFrame:
    """(id, blocks): vertices in two blocks or more."""
    ends = blocks.select("block", F.explode(F.array("src", "dst")).alias("id")).distinct()
    return ends.groupBy("id").agg(F.array_sort(F.collect_list("block")).alias("blocks")).filter(F.size("blocks") > 1)


def border_rows(blocks: DataFrame) -> DataFrame:
    """(id, block): the same, a row for each."""
    return border_of(blocks).select("id", F.explode("blocks").alias("block"))


def shared_weights(border: DataFrame) -> dict[tuple[int, int], int]:
    """(block, block) -> vertices they share; a row per pair of neighbouring blocks."""
    other = border.withColumnRenamed("block", "b")
    pairs = border.join(other, "id").filter("block < b").groupBy("block", "b").agg(F.count(F.lit(1)).alias("n"))
    return {(r[0], r[1]): r[2] for r in pairs.collect()}


def choose_mode(edge_count: int, memory_bytes: int, row_bytes: int = 48) -> str:
    """``memory`` if edges and state fit, else ``blocks``."""
    return "memory" if edge_count * row_bytes <= memory_bytes else "blocks"


def block_count(edge_count: int, block_bytes: int = BLOCK_BYTES, least: int = 1) -> int:
    return max(least, math.ceil(edge_count * EDGE_BYTES / block_bytes))


def within_budget(blocks: DataFrame, block_bytes: int = BLOCK_BYTES) -> tuple[DataFrame, dict[int, int]]:
    """``blocks`` with each over the budget dealt to several by its edges' hash, and edges by block.

    A hub's edges, which a cut by one end keeps together, are split this way too.
    """
    sizes = {r[0]: r[1] for r in blocks.groupBy("block").count().collect()}
    most = max(1, block_bytes // EDGE_BYTES)
    ways, nxt = [], max(sizes, default=-1) + 1
    for b in sorted(sizes):
        if sizes[b] > most:
            n = math.ceil(1.25 * sizes[b] / most)  # hashes do not fall quite evenly
            ways.append((b, n, nxt))
            nxt += n
    if not ways:
        return blocks, sizes
    table = F.broadcast(blocks.sparkSession.createDataFrame(ways, "block int, n int, first int"))  # a row per block
    part = F.pmod(F.xxhash64("src", "dst"), F.col("n")) + F.col("first")
    split = blocks.join(table, "block", "left").withColumn("block", F.coalesce(part.cast("int"), "block")).drop("n", "first")
    return split, {r[0]: r[1] for r in split.groupBy("block").count().collect()}


def run_blocks(
    program: LockstepProgram, blocks: DataFrame, groups: dict[int, int] | None = None, policy: str | None = None,
    memory_budget: int | None = None, concurrent: int = 1, prefetch: bool = False, persist_updates: bool = False,
    metrics: RunMetrics | None = None, most_rounds: int | None = None, block_bytes: int = BLOCK_BYTES, state_path: str | None = None,
) -> DataFrame:
    """Run to the fixpoint.  No flag changes the answer.

    Blocks of a group are one block for the program: ``groups`` (block -> group)
    says which, or ``policy`` (shared, rand, static) grows them under
    ``memory_budget`` bytes.  With a budget, the groups of a round also run in
    waves of at most that size, ``concurrent`` waves at a time; ``prefetch`` loads
    the next wave's edges while one computes.  ``persist_updates`` writes the
    exchanged cells.  Rounds go on until nothing changes; with ``most_rounds``,
    running out of them raises.  With ``state_path``, each round is committed
    there, and a run that finds a commit goes on from it.
    """
    metrics = metrics if metrics is not None else RunMetrics()
    spark = blocks.sparkSession
    store = StateStore(spark, state_path or scratch_path(spark, "states"))
    noted = store.resume() if state_path else None
    if noted:
        edges_path, sizes = noted["edges"], {int(b): n for b, n in noted["sizes"].items()}
    else:
        blocks, sizes = within_budget(blocks, block_bytes)
        if policy:
            # Groups are of whole blocks, so their memory is the sum of their edges'.
            weights = shared_weights(border_rows(blocks)) if policy == "shared" else {}
            made = schedule.make_groups(weights, {b: n * EDGE_BYTES for b, n in sizes.items()}, memory_budget or block_bytes, policy)
            groups = {b: i for i, group in enumerate(made) for b in group}
        if groups:
            mapping = spark.createDataFrame(list(groups.items()), "block int, grp int")
            blocks = blocks.join(F.broadcast(mapping), "block").withColumn("block", F.col("grp")).drop("grp")
            merged: dict[int, int] = {}
            for b, n in sizes.items():
                merged[groups[b]] = merged.get(groups[b], 0) + n
            sizes = merged
        edges_path = f"{store.folder.path}/edges"
        blocks.repartition("block").write.mode("overwrite").option("compression", "zstd").partitionBy("block").parquet(edges_path)
    edges = spark.read.schema(StructType([*[f for f in blocks.schema if f.name != "block"], blocks.schema["block"]])).parquet(edges_path)
    program.prepare(edges)
    folder_bytes = {b: Folder(spark, f"{edges_path}/block={b}").size() for b in sizes}

    def of(ids: list[int]) -> DataFrame:
        return edges.filter(F.col("block").isin(ids))  # a partition filter: other folders are not listed

    def waves(ids: list[int]) -> list[list[int]]:
        if memory_budget is None and concurrent == 1:
            return [ids]
        room = memory_budget or math.ceil(sum(sizes[b] for b in ids) * EDGE_BYTES / (2 * concurrent))
        out: list[list[int]] = []
        used = 0
        for b in ids:
            if not out or used + sizes[b] * EDGE_BYTES > room:
                out.append([])
                used = 0
            out[-1].append(b)
            used += sizes[b] * EDGE_BYTES
        return out

    def work(ids: list[int], step) -> tuple[list[int], int]:
        """Run a step on blocks, wave by wave; the blocks that changed, and how many rows.  Any failure is raised."""
        plan = waves(ids)
        loaded: dict[int, DataFrame] = {}

        def load(i: int) -> None:
            if prefetch and i < len(plan):
                loaded[i] = of(plan[i]).persist()
                loaded[i].count()

        def run(i: int) -> list[int]:
            # A step reads the old state of its own blocks alone, so no wave of a round sees another's news.
            return store.put(step(loaded[i] if i in loaded else of(plan[i]), plan[i]))

        written: list[int] = []
        with ThreadPoolExecutor(max_workers=concurrent + 1) as pool:
            if prefetch:
                ahead = pool.submit(load, 0)
                for i in range(len(plan)):
                    ahead.result()
                    now, ahead = pool.submit(run, i), pool.submit(load, i + 1)
                    written += now.result()
                    loaded.pop(i).unpersist()
                ahead.result()
            elif concurrent > 1:
                for f in [pool.submit(run, i) for i in range(len(plan))]:
                    written += f.result()
            else:
                for i in range(len(plan)):
                    written += run(i)
        counts = {r[0]: r[1] for r in store.read(written).filter("changed").groupBy("block").count().collect()} if written else {}
        return sorted(counts), sum(counts.values())

    everyone = sorted(sizes)
    if noted:
        done, ran, cells = noted["round"], noted["ran"], None
        if noted["cells"]:
            cells = spark.read.parquet(noted["cells"])
            cells._durable_path = noted["cells"]
    else:
        began = time.time()
        ran, rows = work(everyone, lambda e, ids: program.seed_step(e))
        metrics.note(active_blocks=len(everyone), changed=rows, edges_read=sum(sizes.values()), bytes_read=sum(folder_bytes.values()), seconds=time.time() - began)
        done, cells = 0, None
        store.commit(done, {"edges": edges_path, "sizes": sizes, "ran": ran, "cells": None})
    while ran:
        if done == most_rounds:
            raise RuntimeError(f"blocks still change after {most_rounds} rounds")
        began, done = time.time(), done + 1
        news = store.read(ran).filter("changed")
        offers = program.publish(news).select("id", "value", F.lit(True).alias("new"))
        known = offers if cells is None else cells.select("id", "value", F.lit(False).alias("new")).unionByName(offers)
        merged_cells = known.groupBy("id").agg(program.merge("value").alias("value"), F.max(F.when(~F.col("new"), F.col("value"))).alias("was"))
        merged_cells = durable(merged_cells.select("id", "value", (~F.col("value").eqNullSafe(F.col("was"))).alias("fresh")), "cells")
        updates = merged_cells.filter("fresh").select("id", "value")
        if (asked := program.asks(news)) is not None:
            updates = updates.unionByName(merged_cells.filter("NOT fresh").join(asked.distinct(), "id", "left_semi").select("id", "value"))
        if persist_updates:
            updates = durable(updates, "updates")
        hear = updates.join(program.subscribers(store.read()), "id").select("block").distinct()
        active = sorted(r[0] for r in hear.collect())
        read = sum(folder_bytes[b] for b in active) if program.reads_edges else 0
        read += store.size(active)
        ran, rows = work(active, lambda e, ids: program.delta_step(e, store.read(ids), updates)) if active else ([], 0)
        metrics.note(
            active_blocks=len(active), changed=rows, edges_read=sum(sizes[b] for b in active) if program.reads_edges else 0,
            bytes_read=read, seconds=time.time() - began,
        )
        store.commit(done, {"edges": edges_path, "sizes": sizes, "ran": ran, "cells": merged_cells._durable_path})
        discard(cells, updates if persist_updates else None)
        cells = merged_cells
    out = durable(program.assemble(store.read()), "answer")
    program.close()
    discard(cells)
    if not state_path:
        store.folder.delete()
    return out


def roots_of(src, dst):
    """(ids, smallest id of each one's component) of edges in two arrays: hook, jump, contract on whole arrays."""
    import numpy as np

    ids, ends = np.unique(np.concatenate([src, dst]), return_inverse=True)
    u, v = ends[: len(src)], ends[len(src) :]
    parent = np.arange(len(ids))
    while len(u):
        np.minimum.at(parent, np.maximum(u, v), np.minimum(u, v))
        while not np.array_equal(parent, up := parent[parent]):
            parent = up
        u, v = parent[u], parent[v]
        apart = u != v
        u, v = u[apart], v[apart]
    return ids, ids[parent]


def local_roots(blocks: DataFrame) -> DataFrame:
    """(block, id, root): components inside each block, by an Arrow kernel on whole columns.

    A block is one group, so its edges have to fit a worker: ``within_budget`` sees to that.
    """
    import pandas as pd

    def kernel(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        ids, roots = roots_of(pdf["src"].to_numpy(), pdf["dst"].to_numpy())
        return pd.DataFrame({"block": key[0], "id": ids, "root": roots})

    return blocks.select("block", "src", "dst").groupBy("block").applyInPandas(kernel, "block int, id long, root long")


class Components(LockstepProgram):
    """Weakly connected components.

    The members of a block's trees are written once.  The state is a row per tree
    that touches the border: its root and its present label.  A block hears of the
    cells of its border vertices and of the labels that its trees carry (roots
    subscribe), so when a label falls all trees under it fall with it, which makes
    the rounds logarithmic in the diameter of the block graph.
    """

    reads_edges = False

    def prepare(self, blocks: DataFrame) -> None:
        self.members = durable(local_roots(blocks), "members")
        border = border_rows(blocks)
        self.ports = durable(self.members.join(border, ["block", "id"]).select("block", "id", "root"), "ports")

    def close(self) -> None:
        discard(self.members, self.ports)

    def seed_step(self, blocks: DataFrame) -> DataFrame:
        mine = blocks.select("block").distinct()
        trees = self.ports.select("block", "root").distinct().join(mine, "block", "left_semi")
        return trees.select("block", "root", F.col("root").alias("label"), F.col("root").alias("was"), F.lit(True).alias("changed"))

    def publish(self, state: DataFrame) -> DataFrame:
        at_border = self.ports.join(state, ["block", "root"]).select("id", F.col("label").alias("value"))
        # What a tree's root, and the label that it had, are called now.
        names = F.explode(F.array("root", "was")).alias("id")
        return at_border.unionByName(state.select(names, F.col("label").alias("value")).filter("id <> value"))

    def subscribers(self, state: DataFrame) -> DataFrame:
        return self.ports.select("id", "block").unionByName(state.select(F.col("label").alias("id"), "block"))

    def asks(self, state: DataFrame) -> DataFrame:
        # A label taken up now may have fallen before; without its cell, each tree would follow one step behind.
        return state.select(F.col("label").alias("id"))

    def delta_step(self, blocks: DataFrame, state: DataFrame, updates: DataFrame) -> DataFrame:
        heard = self.ports.join(state.select("block").distinct(), "block", "left_semi").join(updates, "id").select("block", "root", "value")
        followed = state.join(updates.withColumnRenamed("id", "label"), "label").select("block", "root", "value")
        low = heard.unionByName(followed).groupBy("block", "root").agg(F.min("value").alias("low"))
        falls = F.coalesce(F.col("low") < F.col("label"), F.lit(False))
        return state.join(low, ["block", "root"], "left").select(
            "block", "root", F.when(falls, F.col("low")).otherwise(F.col("label")).alias("label"), F.col("label").alias("was"), falls.alias("changed")
        )

    def assemble(self, state: DataFrame) -> DataFrame:
        trees = state.select("block", "root", "label")
        return self.members.join(trees, ["block", "root"], "left").groupBy("id").agg(F.min(F.coalesce("label", "root")).alias("component"))


class KernelProgram(LockstepProgram):
    """A program whose state is a value per vertex of a block, worked out on whole columns.

    ``kernel(src, dst, weight, ids, values, opened)`` returns (ids, values,
    changed): ``ids`` and ``values`` are what the block knows, ``opened`` marks
    what it has heard since.  Border vertices are told of and heard of.
    """

    @staticmethod
    def kernel(src, dst, weight, ids, values, opened):
        raise NotImplementedError

    def prepare(self, blocks: DataFrame) -> None:
        self.border = durable(border_rows(blocks), "border")

    def close(self) -> None:
        discard(self.border)

    def publish(self, state: DataFrame) -> DataFrame:
        return state.join(self.border, ["id", "block"], "left_semi").select("id", "value")

    def subscribers(self, state: DataFrame) -> DataFrame:
        return self.border

    def start(self, blocks: DataFrame) -> DataFrame:
        """(block, id, value, opened): what blocks know at first."""
        return blocks.select("block", F.col("src").alias("id"), F.lit(None).cast("long").alias("value"), F.lit(False).alias("opened")).limit(0)

    def hear(self, blocks: DataFrame, state: DataFrame, updates: DataFrame) -> DataFrame:
        """(block, id, value, opened): the state with the updates in it, where they better it."""
        mine = blocks.select("block").distinct()  # a block may know nothing yet
        news = updates.join(self.border, "id").join(F.broadcast(mine), "block", "left_semi").select("block", "id", F.col("value").alias("news"))
        better = F.coalesce(F.col("news") < F.coalesce("value", F.lit((1 << 63) - 1)), F.lit(False))
        return state.select("block", "id", "value").join(news, ["block", "id"], "full").select(
            "block", "id", F.when(better, F.col("news")).otherwise(F.col("value")).alias("value"), better.alias("opened")
        )

    def seed_step(self, blocks: DataFrame) -> DataFrame:
        return self._run(blocks, self.start(blocks))

    def delta_step(self, blocks: DataFrame, state: DataFrame, updates: DataFrame) -> DataFrame:
        return self._run(blocks, self.hear(blocks, state, updates))

    def _run(self, blocks: DataFrame, known: DataFrame) -> DataFrame:
        import pandas as pd

        work = self.kernel

        def step(key: tuple, edges: pd.DataFrame, mine: pd.DataFrame) -> pd.DataFrame:
            ids, values, changed = work(
                edges["src"].to_numpy(), edges["dst"].to_numpy(), edges["weight"].to_numpy(),
                mine["id"].to_numpy(), mine["value"].to_numpy(), mine["opened"].to_numpy(dtype=bool),
            )
            return pd.DataFrame({"block": key[0], "id": ids, "value": values, "changed": changed})

        weight = F.col("weight") if "weight" in blocks.columns else F.lit(1)
        edges = blocks.select("block", "src", "dst", weight.cast("long").alias("weight"))
        known = known.select(*[F.col(c).alias(c) for c in known.columns])  # columns of its own, where it was made from the same edges
        return edges.groupBy("block").cogroup(known.groupBy("block")).applyInPandas(step, "block int, id long, value long, changed boolean")


class ShortestPaths(KernelProgram):
    """Distances from one source: relax inside blocks until quiet, or by one hop, and exchange at the border."""

    def __init__(self, source: int, one_hop: bool = False):
        self.source, self.one_hop = source, one_hop

    def start(self, blocks: DataFrame) -> DataFrame:
        ends = blocks.select("block", F.explode(F.array("src", "dst")).alias("id")).filter(F.col("id") == self.source).distinct()
        return ends.select("block", "id", F.lit(0).cast("long").alias("value"), F.lit(True).alias("opened"))

    @property
    def kernel(self):
        one_hop = self.one_hop

        def relax(src, dst, weight, ids, values, opened):
            import numpy as np

            far = np.iinfo(np.int64).max
            names, at = np.unique(np.concatenate([src, dst, ids]).astype(np.int64), return_inverse=True)
            u, v, own = at[: len(src)], at[len(src) : 2 * len(src)], at[2 * len(src) :]
            dist = np.full(len(names), far)
            dist[own] = values
            front = np.zeros(len(names), dtype=bool)
            front[own] = opened
            changed = front.copy()
            while front.any():
                out = front[u]
                old = dist.copy()
                np.minimum.at(dist, v[out], dist[u[out]] + weight[out])
                front = dist < old
                changed |= front
                if one_hop:
                    break
            reached = dist < far
            return names[reached], dist[reached], changed[reached]

        return relax

    def publish(self, state: DataFrame) -> DataFrame:
        # By one hop, a vertex goes on when its own cell is heard of, in every block that has it.
        return state.select("id", "value") if self.one_hop else super().publish(state)

    def subscribers(self, state: DataFrame) -> DataFrame:
        return state.select("id", "block").unionByName(self.border).distinct() if self.one_hop else self.border

    def hear(self, blocks: DataFrame, state: DataFrame, updates: DataFrame) -> DataFrame:
        known = super().hear(blocks, state, updates)
        if not self.one_hop:
            return known
        return known.join(updates.select("id", F.lit(True).alias("told")), "id", "left").select("block", "id", "value", (F.col("opened") | F.coalesce("told", F.lit(False))).alias("opened"))

    def assemble(self, state: DataFrame) -> DataFrame:
        return state.groupBy("id").agg(F.min("value").alias("dist")).select(F.lit(self.source).alias("source"), "id", "dist")


class Labels(KernelProgram):
    """Components by flooding: the smallest id goes one hop a round inside a block and over the border (no contraction).

    Edges have to lie both ways round.
    """

    def start(self, blocks: DataFrame) -> DataFrame:
        ends = blocks.select("block", F.explode(F.array("src", "dst")).alias("id")).distinct()
        return ends.select("block", "id", F.col("id").alias("value"), F.lit(True).alias("opened"))

    @staticmethod
    def kernel(src, dst, weight, ids, values, opened):
        import numpy as np

        order = np.argsort(ids)
        names, label = ids[order].astype(np.int64), values[order].astype(np.int64)
        front = opened[order]
        u, v = np.searchsorted(names, src), np.searchsorted(names, dst)
        out = front[u]
        new = label.copy()
        np.minimum.at(new, v[out], label[u[out]])
        return names, new, front | (new < label)

    def publish(self, state: DataFrame) -> DataFrame:
        return state.select("id", "value")

    def subscribers(self, state: DataFrame) -> DataFrame:
        return state.select("id", "block")

    def hear(self, blocks: DataFrame, state: DataFrame, updates: DataFrame) -> DataFrame:
        low = state.join(updates.withColumnRenamed("value", "news"), "id", "left")
        # A cell that has just fallen opens its vertex in every block, the one that lowered it too.
        return low.select("block", "id", F.least("value", "news").alias("value"), F.col("news").isNotNull().alias("opened"))

    def assemble(self, state: DataFrame) -> DataFrame:
        return state.groupBy("id").agg(F.min("value").alias("component"))


def smallest_free(owner, colors):
    """(owners, smallest colour that none of its pairs has), from pairs of arrays."""
    import numpy as np

    pairs = np.unique(np.stack([owner, colors]), axis=1)
    owners, first, count = np.unique(pairs[0], return_index=True, return_counts=True)
    place = np.arange(pairs.shape[1]) - np.repeat(first, count)
    gap = np.where(pairs[1] != place, place, np.iinfo(np.int64).max)
    return owners, np.minimum(np.minimum.reduceat(gap, first), count) if len(first) else count


class Coloring(KernelProgram):
    """Greedy colours in order of priority, on edges (src, dst) where dst waits for src.

    Blocks have to hold all that a vertex waits for, so the cut is by ``dst``.  A
    block colours whatever its known colours allow, layer by layer, and tells the
    colours that vertices elsewhere wait for.
    """

    def prepare(self, blocks: DataFrame) -> None:
        owned = blocks.select(F.col("dst").alias("id"), F.col("block").alias("own")).distinct()
        needed = blocks.select(F.col("src").alias("id"), "block").distinct()
        # Who waits for a vertex of another block; a vertex that waits for none is coloured wherever it is.
        self.border = durable(needed.join(owned, "id").filter("own <> block").select("id", "block"), "border")
        self.waiting = durable(owned.select("id").distinct(), "waiting")

    def close(self) -> None:
        discard(self.border, self.waiting)

    def start(self, blocks: DataFrame) -> DataFrame:
        free = blocks.select("block", F.col("src").alias("id")).distinct().join(self.waiting, "id", "left_anti")
        return free.select("block", "id", F.lit(0).cast("long").alias("value"), F.lit(True).alias("opened"))

    def publish(self, state: DataFrame) -> DataFrame:
        return state.join(self.border.select("id").distinct(), "id", "left_semi").select("id", "value")

    @staticmethod
    def kernel(src, dst, weight, ids, values, opened):
        import numpy as np

        names, at = np.unique(np.concatenate([src, dst, ids]).astype(np.int64), return_inverse=True)
        u, v, own = at[: len(src)], at[len(src) : 2 * len(src)], at[2 * len(src) :]
        color = np.full(len(names), -1, dtype=np.int64)
        color[own] = values
        new = np.zeros(len(names), dtype=bool)
        while True:
            blocked = np.zeros(len(names), dtype=bool)
            blocked[v[color[u] < 0]] = True
            ready = np.zeros(len(names), dtype=bool)
            ready[v] = True
            ready &= ~blocked & (color < 0)
            if not ready.any():
                break
            mine = ready[v]
            who, free = smallest_free(v[mine], color[u[mine]])
            color[who] = free
            new[who] = True
        known = color >= 0
        return names[known], color[known], new[known]

    def assemble(self, state: DataFrame) -> DataFrame:
        return state.groupBy("id").agg(F.min("value").cast("int").alias("color"))


def forest_by_blocks(blocks: DataFrame, contraction: bool = True) -> DataFrame:
    """Minimum spanning forest: local forests first, then a forest of what they leave.

    An edge that is in no forest of its block is the heaviest of a cycle there,
    so it is in no forest of the whole.  The rest is joined by contraction, or by
    flooding labels (``contraction=False``).
    """
    import pandas as pd

    from lockgraph.plans.forest import msf

    def kernel(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        low, high = np.minimum(pdf["src"], pdf["dst"]).to_numpy(), np.maximum(pdf["src"], pdf["dst"]).to_numpy()
        weight = pdf["weight"].to_numpy()
        order = np.lexsort([high, low, weight])
        low, high, weight = low[order], high[order], weight[order]
        ids, ends = np.unique(np.concatenate([low, high]), return_inverse=True)
        tree = np.arange(len(ids))  # the tree of each vertex
        u, v = ends[: len(low)], ends[len(low) :]
        kept = np.zeros(len(low), dtype=bool)
        while True:
            a, b = tree[u], tree[v]
            out = np.flatnonzero(a != b)
            if not len(out):
                break
            # Edges are in order, so the first one of a tree is its lightest.
            pick = np.full(len(ids), len(low))
            np.minimum.at(pick, a[out], out)
            np.minimum.at(pick, b[out], out)
            chosen = np.unique(pick[pick < len(low)])
            kept[chosen] = True
            names, roots = roots_of(a[chosen], b[chosen])
            to = np.arange(len(ids))
            to[names] = roots
            tree = to[tree]
        return pd.DataFrame({"src": low[kept], "dst": high[kept], "weight": weight[kept]})

    blocks, _ = within_budget(blocks)
    local = blocks.select("block", "src", "dst", "weight").groupBy("block").applyInPandas(kernel, "src long, dst long, weight long")
    left = durable(local, "local_forests")
    if contraction:
        return msf(left)
    from lockgraph.plans.baselines import msf_by_messages

    return msf_by_messages(left)
