"""The programming model: statuses on vertices and edges, steps that all take at once, writes that meet.

A program declares statuses and changes them in locksteps.  In a step all reads
come before all writes: the old table is read, a new one is made.  A vertex may
read the status of any vertex that it can name, and an edge may write to any
vertex; writes that meet in one cell are settled by a rule.  Edges may be
rewritten, which is how contraction is said.
"""

from __future__ import annotations

from abc import ABC, abstractmethod
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import discard, durable
from lockgraph.plans.fixpoint import LockstepProgram, choose_mode, run_blocks
from lockgraph.sources.graphs import vertices

#: How writes that meet in one cell are settled.  ``common`` wants them equal; ``arbitrary`` takes the least, to be
#: the same on every run; ``first`` takes the one of the smallest writer.
RULES: dict[str, Callable[[Column, Column], Column]] = {
    "min": lambda value, writer: F.min(value),
    "max": lambda value, writer: F.max(value),
    "sum": lambda value, writer: F.sum(value),
    "arbitrary": lambda value, writer: F.min(value),
    "first": lambda value, writer: F.min_by(value, writer),
    "append": lambda value, writer: F.array_sort(F.collect_list(value)),
    "common": lambda value, writer: F.when(F.count_distinct(value) <= 1, F.min(value)).otherwise(
        F.raise_error("writes that have to agree differ").cast("long")
    ),
}


class Lockstep:
    """A graph in a run: edges (src, dst, ...) and the statuses declared on them."""

    def __init__(self, edges: DataFrame, ids: DataFrame | None = None):
        self.edges = durable(edges, "edges")
        self.state = durable((vertices(edges) if ids is None else ids).select("id"), "state")
        self.counters: dict[str, int] = {}
        self.steps = 0

    def _state(self, new: DataFrame) -> None:
        old, self.state = self.state, durable(new, "state")
        discard(old)
        self.steps += 1

    def _edges(self, new: DataFrame) -> None:
        old, self.edges = self.edges, durable(new, "edges")
        discard(old)
        self.steps += 1

    def declare(self, vertex: dict[str, Column] | None = None, edge: dict[str, Column] | None = None, counters: dict[str, int] | None = None) -> None:
        """Statuses with their first values, over ``id`` or over the columns of an edge; counters for the whole."""
        if vertex:
            self._state(self.state.withColumns(vertex))
        if edge:
            self._edges(self.edges.withColumns(edge))
        self.counters |= counters or {}

    def vertex_lockstep(self, write: dict[str, Column], reads: dict[str, tuple[str, str]] | None = None, where: Column | None = None) -> int:
        """Write statuses of all vertices (or those ``where``); how many rows changed.

        ``reads`` names what is read from elsewhere: alias -> (status, pointer
        column), e.g. {"grand": ("parent", "parent")} is the parent's parent.
        """
        seen = self.state
        for alias, (status, pointer) in (reads or {}).items():
            there = self.state.select(F.col("id").alias("__at"), F.col(status).alias(alias))
            seen = seen.join(there, seen[pointer] == F.col("__at"), "left").drop("__at")
        chosen = F.lit(True) if where is None else F.coalesce(where, F.lit(False))
        new = {k: F.when(chosen, v).otherwise(F.col(k)) for k, v in write.items()}
        moved = F.lit(False)
        for k in write:
            moved = moved | ~F.col(f"__new_{k}").eqNullSafe(F.col(k))
        staged = seen.withColumns({f"__new_{k}": v for k, v in new.items()}).withColumn("__moved", moved)
        keep = [F.col(f"__new_{c}").alias(c) if c in write else F.col(c) for c in self.state.columns]
        both = durable(staged.select(*keep, "__moved"), "stepped")
        changed = both.filter("__moved").count()
        self._state(both.drop("__moved"))
        discard(both)
        return changed

    def _ends(self) -> DataFrame:
        """Edges with the statuses of both ends as src_... and dst_..."""
        names = [c for c in self.state.columns if c != "id"]
        out = self.edges
        for end in ("src", "dst"):
            out = out.join(self.state.select(F.col("id").alias(end), *[F.col(c).alias(f"{end}_{c}") for c in names]), end)
        return out

    def edge_lockstep(
        self, status: str, target: Column, value: Column, rule: str = "min", where: Column | None = None,
        accept: Callable[[Column, Column], Column] | None = None,
    ) -> int:
        """Every edge (or those ``where``) writes ``value`` to ``status`` of vertex ``target``; how many cells changed.

        ``rule`` settles writes that meet; ``accept`` (old, written) says what
        becomes of the cell, by default what was written.
        """
        seen = self._ends()
        if where is not None:
            seen = seen.filter(where)
        writes = seen.select(target.alias("id"), value.alias("__value"), F.struct("src", "dst").alias("__writer"))
        settled = writes.groupBy("id").agg(RULES[rule](F.col("__value"), F.col("__writer")).alias("__written"))
        kept = F.col("__written") if accept is None else accept(F.col(status), F.col("__written"))
        new = F.when(F.col("__written").isNull(), F.col(status)).otherwise(kept)
        both = durable(self.state.join(settled, "id", "left").withColumn("__new", new), "stepped")
        changed = both.filter(~F.col("__new").eqNullSafe(F.col(status))).count()
        self._state(both.select(*[F.col("__new").alias(c) if c == status else F.col(c) for c in self.state.columns]))
        discard(both)
        return changed

    def edge_status_lockstep(self, write: dict[str, Column], where: Column | None = None) -> None:
        """Edges write their own statuses, reading those of both ends."""
        chosen = F.lit(True) if where is None else F.coalesce(where, F.lit(False))
        seen = self._ends().withColumns({f"__new_{k}": F.when(chosen, v).otherwise(F.col(k)) for k, v in write.items()})
        self._edges(seen.select(*[F.col(f"__new_{c}").alias(c) if c in write else F.col(c) for c in self.edges.columns]))

    def rewrite_edges(self, src: Column, dst: Column, keep: Column | None = None, merge: dict[str, str] | None = None) -> int:
        """Replace each edge by (src, dst), both over the statuses of its ends; how many are left.

        Edges that ``keep`` does not hold for go.  Edges that become equal are one;
        their other columns are settled by the rules of ``merge``.
        """
        seen = self._ends() if keep is None else self._ends().filter(keep)
        other = [c for c in self.edges.columns if c not in ("src", "dst")]
        moved = seen.select(src.alias("__src"), dst.alias("__dst"), F.struct("src", "dst").alias("__writer"), *other)
        pairs = moved.groupBy(F.col("__src").alias("src"), F.col("__dst").alias("dst"))
        if other:
            new = pairs.agg(*[RULES[(merge or {}).get(c, "min")](F.col(c), F.col("__writer")).alias(c) for c in other])
        else:
            new = pairs.agg(F.count(F.lit(1))).select("src", "dst")
        self._edges(new)
        return self.edges.count()


class Program(ABC):
    """What a user writes: the steps on the whole graph and, to run in blocks, the steps on a block."""

    @abstractmethod
    def memory(self, graph: Lockstep) -> DataFrame:
        """The answer, by locksteps."""

    def blocks(self) -> LockstepProgram:
        raise NotImplementedError(f"{type(self).__name__} has no steps for blocks")


def run(program: Program, edges: DataFrame, mode: str = "auto", blocks: DataFrame | None = None, memory_bytes: int = 1 << 30, **flags) -> DataFrame:
    """The program's answer; ``auto`` runs on the whole graph where it fits in ``memory_bytes``, else in blocks."""
    from lockgraph.plans.fixpoint import block_count
    from lockgraph.plans.partition import edge_cut

    if mode == "auto":
        mode = choose_mode(edges.count(), memory_bytes)
    if mode == "memory":
        return program.memory(Lockstep(edges))
    if blocks is None:
        blocks = edge_cut(edges, block_count(edges.count(), least=2))
    return run_blocks(program.blocks(), blocks, **flags)


class ComponentsProgram(Program):
    """Weakly connected components: hook the larger root under the smaller, jump to roots, contract, until no edge is left."""

    def memory(self, graph: Lockstep) -> DataFrame:
        graph.declare(vertex={"parent": F.col("id")})
        graph.rewrite_edges(F.col("src_parent"), F.col("dst_parent"), keep=F.col("src") != F.col("dst"))
        while graph.edges.limit(1).count():
            low, high = F.least("src_parent", "dst_parent"), F.greatest("src_parent", "dst_parent")
            graph.edge_lockstep("parent", target=high, value=low, rule="min")
            while graph.vertex_lockstep({"parent": F.col("grand")}, reads={"grand": ("parent", "parent")}):
                pass
            graph.rewrite_edges(F.col("src_parent"), F.col("dst_parent"), keep=F.col("src_parent") != F.col("dst_parent"))
        return graph.state.select("id", F.col("parent").alias("component"))

    def blocks(self) -> LockstepProgram:
        from lockgraph.plans.fixpoint import Components

        return Components()


class DistancesProgram(Program):
    """Shortest distances from one source: edges write to their destination, the least stays."""

    def __init__(self, source: int):
        self.source = source

    def memory(self, graph: Lockstep) -> DataFrame:
        graph.declare(vertex={"dist": F.when(F.col("id") == self.source, 0).cast("long")})
        reached = F.col("src_dist").isNotNull()
        while graph.edge_lockstep("dist", F.col("dst"), F.col("src_dist") + F.col("weight"), "min", where=reached, accept=F.least):
            pass
        return graph.state.filter("dist IS NOT NULL").select(F.lit(self.source).alias("source"), "id", "dist")

    def blocks(self) -> LockstepProgram:
        from lockgraph.plans.fixpoint import ShortestPaths

        return ShortestPaths(self.source)
