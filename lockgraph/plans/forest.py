"""Minimum spanning forest by contraction.

Each round every tree picks its lightest outgoing edge under the total order
(weight, low end, high end), trees hook along the picks (of two trees that pick
each other the smaller root stays), pointers are jumped to roots, and edges are
rewritten to roots, keeping the lightest of each pair of trees.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.plans.components import flatten
from lockgraph.plans.paths import Relaxations


def msf(edges: DataFrame, trace: Relaxations | None = None) -> DataFrame:
    """(src, dst, weight) of the forest, src < dst."""
    low, high = F.least("src", "dst"), F.greatest("src", "dst")
    flat = edges.filter("src <> dst").select(low.alias("u"), high.alias("v"), "weight").groupBy("u", "v").agg(F.min("weight").alias("weight"))
    left = durable(flat.select(F.col("u").alias("a"), F.col("v").alias("b"), "weight", "u", "v"), "forest_edges")
    kept: DataFrame | None = None
    while True:
        count = left.count()
        if not count:
            break
        if trace is not None:
            trace.improved.append(count)
        edge = F.struct("weight", "u", "v")
        ends = left.select(edge.alias("e"), F.explode(F.array(F.struct(F.col("a").alias("x"), F.col("b").alias("y")), F.struct(F.col("b").alias("x"), F.col("a").alias("y")))).alias("p"))
        picks = durable(
            ends.groupBy(F.col("p.x").alias("id")).agg(F.min(F.struct("e", F.col("p.y").alias("to"))).alias("m"))
            .select("id", F.col("m.to").alias("to"), F.col("m.e").alias("e")),
            "picks",
        )
        mutual = picks.select(F.col("id").alias("to"), F.col("to").alias("back"))
        parents = picks.join(mutual, "to").select(
            "id", F.when((F.col("back") == F.col("id")) & (F.col("id") < F.col("to")), F.col("id")).otherwise(F.col("to")).alias("parent")
        )
        chosen = picks.select("e.u", "e.v", "e.weight").distinct()
        kept = chosen if kept is None else kept.unionByName(chosen)
        roots = flatten(durable(parents, "hooked"))
        ra = roots.select(F.col("id").alias("a"), F.col("parent").alias("ra"))
        rb = roots.select(F.col("id").alias("b"), F.col("parent").alias("rb"))
        moved = left.join(ra, "a").join(rb, "b").filter("ra <> rb").groupBy(F.least("ra", "rb").alias("a"), F.greatest("ra", "rb").alias("b")).agg(F.min(edge).alias("e"))
        left = durable(moved.select("a", "b", "e.weight", "e.u", "e.v"), "forest_edges")
    if kept is None:
        kept = left
    return kept.select(F.col("u").alias("src"), F.col("v").alias("dst"), "weight")
