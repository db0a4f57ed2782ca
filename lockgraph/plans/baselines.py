"""Baseline computation models: the programs by neighbour-to-neighbour messages.

``Messages`` sends along edges in one of three ways.  ``vertex``: all edges meet
their sources' values every superstep.  ``grid``: edges lie in cells of a grid of
their ends' hashes, all cells are streamed every superstep, and a cell's messages
to a vertex are combined before they leave it.  ``demand``: only edges of the
vertices that have something to say are read.  No program here contracts, jumps
or keeps blocks; each gives the answer of its counterpart and notes supersteps
and edges read.
"""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import discard, durable
from lockgraph.plans.fixpoint import RunMetrics
from lockgraph.sources.graphs import symmetric, vertices

MODELS = ("vertex", "grid", "demand")


class Messages:
    """Edges prepared for one model; ``send`` is a superstep's exchange."""

    def __init__(self, edges: DataFrame, model: str = "vertex", rows: int = 2, columns: int = 2, metrics: RunMetrics | None = None):
        if model not in MODELS:
            raise ValueError(f"model is one of {MODELS}")
        self.model, self.cells, self.metrics = model, rows * columns, metrics
        if model == "grid":
            cell = [F.pmod(F.xxhash64("src"), F.lit(rows)).alias("r"), F.pmod(F.xxhash64("dst"), F.lit(columns)).alias("c")]
            self.edges = durable(edges.select("*", *cell), "grid", partition_by=["r", "c"])
        else:
            self.edges = durable(edges, "edges")
        self.total = self.edges.count()

    def send(self, values: DataFrame, message: Column, combine, speaks: Column | None = None) -> DataFrame:
        """(id, m): messages over the edges out of ``values`` (id and what ``message`` reads), combined.

        ``speaks`` tells which vertices have news; the other models send for all
        that have a value, which changes nothing but the work.
        """
        if speaks is not None and self.model == "demand":
            values = values.filter(speaks)
        joined = self.edges.join(values.withColumnRenamed("id", "src"), "src")
        sent = joined.select(*(["r", "c"] if self.model == "grid" else []), F.col("dst").alias("id"), message.alias("m")).filter("m IS NOT NULL")
        if self.model == "grid":
            sent = sent.groupBy("r", "c", "id").agg(combine("m").alias("m"))
        if self.metrics is not None:
            read = self.total
            if self.model == "demand":
                read = self.edges.join(values.select(F.col("id").alias("src")), "src", "left_semi").count()
            self.metrics.note(edges_read=read, active_blocks=self.cells if self.model == "grid" else 1)
        return sent.groupBy("id").agg(combine("m").alias("m"))

    def noted(self, changed: int) -> None:
        if self.metrics is not None:
            self.metrics.rounds[-1]["changed"] = changed

    def close(self) -> None:
        discard(self.edges)


def lowest_value(link: Messages, state: DataFrame, message: Column, most_rounds: int | None = None) -> DataFrame:
    """(id, value): values fall to the least message until nothing changes; a null value says nothing.

    With ``most_rounds``, running out of them raises.
    """
    state = durable(state.select("id", "value", F.col("value").isNotNull().alias("changed")), "values")
    for done in itertools.count(1):
        got = link.send(state, message, F.min, F.col("changed"))
        falls = F.coalesce(F.col("m") < F.coalesce("value", F.lit((1 << 63) - 1)), F.lit(False))
        nxt = durable(state.select("id", "value").join(got, "id", "left").select("id", F.least("value", "m").alias("value"), falls.alias("changed")), "values")
        changed = nxt.filter("changed").count()
        link.noted(changed)
        discard(state)
        state = nxt
        if not changed:
            return state.select("id", "value")
        if done == most_rounds:
            raise RuntimeError(f"values still change after {most_rounds} supersteps")


def min_label_wcc(edges: DataFrame, model: str = "demand", metrics: RunMetrics | None = None, most_rounds: int | None = None) -> DataFrame:
    """(id, component): the smallest id floods hop by hop, as many rounds as the diameter."""
    link = Messages(symmetric(edges.select("src", "dst")), model, metrics=metrics)
    out = lowest_value(link, vertices(edges).select("id", F.col("id").alias("value")), F.col("value"), most_rounds)
    link.close()
    return out.select("id", F.col("value").alias("component"))


def sssp_by_messages(edges: DataFrame, source: int, model: str = "demand", metrics: RunMetrics | None = None) -> DataFrame:
    """(id, dist): one hop a superstep."""
    link = Messages(edges.select("src", "dst", "weight"), model, metrics=metrics)
    start = vertices(edges).select("id", F.when(F.col("id") == source, 0).cast("long").alias("value"))
    out = lowest_value(link, start, F.col("value") + F.col("weight"))
    link.close()
    return out.filter("value IS NOT NULL").select("id", F.col("value").alias("dist"))


def pagerank_by_messages(edges: DataFrame, model: str = "vertex", iterations: int = 10, damping: int = 85, metrics: RunMetrics | None = None) -> DataFrame:
    """(id, rank) in the units of ``rank``: a superstep per iteration, shares as messages; all vertices speak in all of them."""
    from lockgraph.plans.rank import SCALE

    links = edges.select("src", "dst").distinct()
    link = Messages(links, model, metrics=metrics)
    degrees = links.groupBy("src").agg(F.count(F.lit(1)).alias("deg")).withColumnRenamed("src", "id")
    ids = durable(vertices(links).join(degrees, "id", "left"), "ids")
    n = max(ids.count(), 1)
    base = (100 - damping) * SCALE // 100 // n
    state = ids.withColumn("rank", F.lit(SCALE // n).cast("long"))
    for _ in range(iterations):
        got = link.send(state, F.expr("rank div deg"), F.sum)
        nxt = ids.join(got, "id", "left").select("id", "deg", (F.lit(base) + F.expr(f"(coalesce(m, 0) * {damping}) div 100")).cast("long").alias("rank"))
        nxt = durable(nxt, "ranks")
        discard(state)
        state = nxt
    link.close()
    return state.select("id", "rank")


def color_by_messages(edges: DataFrame, model: str = "vertex", metrics: RunMetrics | None = None) -> DataFrame:
    """(id, color): a coloured vertex tells those that wait for it; one that has heard from all takes the smallest free colour.

    All models send the colours that are known; what has been heard twice is a set's member once.
    """
    from lockgraph.plans.coloring import oriented, smallest_gap

    waits = durable(oriented(edges), "oriented")
    link = Messages(waits, model, metrics=metrics)
    needs = waits.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("need"))
    ids = waits.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    state = durable(
        ids.join(needs, "id", "left").select("id", F.coalesce("need", F.lit(0)).alias("need"), F.array().cast("array<struct<src:bigint,color:int>>").alias("heard"),
                                             F.when(F.col("need").isNull(), 0).alias("color"), F.col("need").isNull().alias("fresh")),
        "colors",
    )
    while state.filter("fresh").limit(1).count():
        said = F.when(F.col("color").isNotNull(), F.struct("src", "color"))
        got = link.send(state.select("id", "color", "fresh"), F.when(said.isNotNull(), F.array(said)), _all_of, F.col("fresh"))
        heard = F.when(F.col("m").isNull(), F.col("heard")).otherwise(F.array_union("heard", "m"))
        both = state.drop("fresh").join(got, "id", "left").select("id", "need", heard.alias("heard"), "color")
        ready = F.col("color").isNull() & (F.size("heard") == F.col("need"))
        nxt = durable(
            both.select("id", "need", "heard", F.when(ready, smallest_gap(F.array_distinct(F.col("heard.color")))).otherwise(F.col("color")).alias("color"), ready.alias("fresh")),
            "colors",
        )
        link.noted(nxt.filter("fresh").count())
        discard(state)
        state = nxt
    link.close()
    discard(waits)
    return state.select("id", "color")


def _all_of(column: str) -> Column:
    return F.array_distinct(F.flatten(F.collect_list(column)))


def msf_by_messages(edges: DataFrame, model: str = "vertex", metrics: RunMetrics | None = None) -> DataFrame:
    """(src, dst, weight) of the forest: in each phase every vertex hears its neighbours' labels and offers its
    lightest edge to another tree, each tree takes the lightest offer, and labels flood along the edges taken."""
    low, high = F.least("src", "dst"), F.greatest("src", "dst")
    flat = durable(edges.filter("src <> dst").select(low.alias("u"), high.alias("v"), "weight").groupBy("u", "v").agg(F.min("weight").alias("weight")), "edges")
    back = flat.select(F.col("v").alias("src"), F.col("u").alias("dst"), "weight", "u", "v")
    link = Messages(flat.select(F.col("u").alias("src"), F.col("v").alias("dst"), "weight", "u", "v").unionByName(back), model, metrics=metrics)
    labels = durable(vertices(flat.select(F.col("u").alias("src"), F.col("v").alias("dst"))).select("id", F.col("id").alias("label")), "labels")
    taken: DataFrame | None = None
    while True:
        # A vertex needs the lightest edge of two different trees at most: one of them is not its own.
        own = F.struct("weight", "u", "v", "label")
        heard = link.send(labels, F.array(own), _lightest_two_trees)
        offers = labels.join(heard, "id").select("label", F.explode(F.filter("m", lambda e: e["label"] != F.col("label"))).alias("e"))
        best = durable(offers.groupBy("label").agg(F.min("e").alias("e")).select("e.u", "e.v", "e.weight").distinct(), "picks")
        count = best.count()
        link.noted(count)
        if not count:
            break
        taken = best if taken is None else durable(taken.unionByName(best).distinct(), "taken")
        tree = Messages(symmetric(taken.select(F.col("u").alias("src"), F.col("v").alias("dst"))), model, metrics=metrics)
        flooded = lowest_value(tree, labels.select("id", F.col("label").alias("value")), F.col("value"))
        labels = durable(flooded.select("id", F.col("value").alias("label")), "labels")
        tree.close()
    link.close()
    out = taken if taken is not None else flat
    return out.select(F.col("u").alias("src"), F.col("v").alias("dst"), "weight")


def _lightest_two_trees(column: str) -> Column:
    """Of lists of (weight, u, v, label): the lightest edge of each of the two best trees."""
    edges = F.array_sort(F.flatten(F.collect_list(column)))

    def add(best: Column, e: Column) -> Column:
        known = F.exists(best, lambda b: b["label"] == e["label"])
        return F.when((F.size(best) < 2) & ~known, F.concat(best, F.array(e))).otherwise(best)

    kind = "array<struct<weight:bigint,u:bigint,v:bigint,label:bigint>>"
    return F.aggregate(edges.cast(kind), F.array().cast(kind), add)


def walk_by_messages(edges: DataFrame, model: str = "vertex", steps: int = 5, seed: int = 42, metrics: RunMetrics | None = None) -> DataFrame:
    """(walker, step, pos): walkers are messages; an edge passes those on that have drawn it."""
    from lockgraph.plans.walk import draw, ranked_neighbours

    out = durable(ranked_neighbours(edges), "neighbours")
    link = Messages(out.select("src", "dst", "at", "deg"), model, metrics=metrics)
    now = durable(vertices(edges).select(F.col("id").alias("walker"), F.lit(0).alias("step"), "id"), "walk")
    done = now
    for i in range(1, steps + 1):
        drawn = draw("walker", i, seed) % F.col("deg") == F.col("at")
        moved = link.edges.join(now.withColumnRenamed("id", "src"), "src").filter(drawn).select("walker", F.lit(i).alias("step"), F.col("dst").alias("id"))
        stay = now.join(out.select(F.col("src").alias("id")), "id", "left_anti").select("walker", F.lit(i).alias("step"), "id")
        if metrics is not None:
            metrics.note(edges_read=link.total, active_blocks=link.cells if model == "grid" else 1)
        now = durable(moved.unionByName(stay), "walk")
        done = done.unionByName(now)
    link.close()
    return done.select("walker", "step", F.col("id").alias("pos"))
