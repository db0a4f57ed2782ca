"""Weakly connected components by hooking, pointer jumping and contraction.

Labels are the smallest id of a component.  An iteration hooks every vertex
under its smallest neighbour (parent <= self, so no cycles), halves the height
of the trees until all point at roots, then rewrites the edges to roots and
drops those inside a tree.  Edges fall by a factor per iteration, so the data
moved is bounded by the first iterations, not by the diameter.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable


@dataclass
class Trace:
    """What the iterations did: edges left before each, jumps of each."""

    edges: list[int] = field(default_factory=list)
    jumps: list[int] = field(default_factory=list)

    @property
    def rounds(self) -> int:
        return len(self.edges)


def hook(edges: DataFrame) -> DataFrame:
    """(id, parent): the smallest id among a vertex of ``edges`` and its neighbours."""
    both = edges.select(F.explode(F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))).alias("e"))
    return both.groupBy(F.col("e.src").alias("id")).agg(F.min("e.dst").alias("low")).select("id", F.least("id", "low").alias("parent"))


def jump(parents: DataFrame) -> DataFrame:
    """Every vertex to its grandparent."""
    up = parents.select(F.col("id").alias("parent"), F.col("parent").alias("grand"))
    return parents.join(up, "parent", "left").select("id", F.coalesce("grand", "parent").alias("parent"))


def contract(edges: DataFrame, parents: DataFrame) -> DataFrame:
    """Edges between roots, one each way round, none inside a tree."""
    s = parents.select(F.col("id").alias("src"), F.col("parent").alias("a"))
    d = parents.select(F.col("id").alias("dst"), F.col("parent").alias("b"))
    return (
        edges.join(s, "src").join(d, "dst").filter("a <> b")
        .select(F.least("a", "b").alias("src"), F.greatest("a", "b").alias("dst")).distinct()
    )


def flatten(parents: DataFrame, trace: Trace | None = None) -> DataFrame:
    """Jump until every vertex points at a root."""
    jumps = 0
    while True:
        nxt = durable(jump(jump(parents)).join(parents.withColumnRenamed("parent", "was"), "id"), "jumped")
        jumps += 2
        moved = nxt.filter("parent <> was").limit(1).count()
        parents = nxt.select("id", "parent")
        if not moved:
            if trace is not None:
                trace.jumps.append(jumps)
            return parents


def component_labels(edges: DataFrame, trace: Trace | None = None) -> DataFrame:
    """(id, component) for every vertex that an edge touches; ``edges`` has src and dst."""
    edges = durable(
        edges.filter("src <> dst").select(F.least("src", "dst").alias("src"), F.greatest("src", "dst").alias("dst")).distinct(),
        "edges",
    )
    labels: DataFrame | None = None
    while True:
        left = edges.count()
        if not left:
            break
        if trace is not None:
            trace.edges.append(left)
        parents = flatten(durable(hook(edges), "hooked"), trace)
        edges = durable(contract(edges, parents), "contracted")
        if labels is None:
            labels = parents.withColumnRenamed("parent", "component")
        else:
            up = parents.select(F.col("id").alias("component"), F.col("parent").alias("root"))
            labels = labels.join(up, "component", "left").select("id", F.coalesce("root", "component").alias("component"))
    if labels is None:
        return edges.select(F.col("src").alias("id"), F.col("src").alias("component"))
    return labels
