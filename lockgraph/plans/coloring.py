"""Vertex colouring by priority rounds, and speculative colouring with repairs.

In the priority form a vertex is coloured once all neighbours of higher
priority are; it takes the smallest colour free among them.  Priority is the
degree, then a hash of the id: ids in order would make a path wait for its
neighbours one by one, hashes make the longest wait logarithmic.  The outcome is
that of the sequential greedy method in that order, so it is the same for any
partitioning.
"""

from __future__ import annotations

import itertools
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import discard, durable
from lockgraph.functions.ranking import ranked, running_sum
from lockgraph.plans.paths import Relaxations
from lockgraph.sources.graphs import hash_number, symmetric


def smallest_gap(taken: Column | str) -> Column:
    """Smallest non-negative integer that is not in the array ``taken``."""
    return F.array_min(F.array_except(F.sequence(F.lit(0), F.size(taken)), taken))


def oriented(edges: DataFrame) -> DataFrame:
    """(src, dst): dst waits for src, which has the higher priority."""
    both = symmetric(edges.select("src", "dst")).filter("src <> dst")
    rank = lambda side: F.struct(F.col(f"{side}_deg"), -hash_number(F.col(side).cast("string")), -F.col(side))
    degrees = both.groupBy("src").agg(F.count(F.lit(1)).alias("src_deg"))
    own = both.join(degrees, "src").join(degrees.select(F.col("src").alias("dst"), F.col("src_deg").alias("dst_deg")), "dst")
    return own.filter(rank("src") > rank("dst")).select("src", "dst")


def color(edges: DataFrame, trace: Relaxations | None = None, waits: DataFrame | None = None) -> DataFrame:
    """(id, color).  Colours travel along oriented edges once, when they are fixed."""
    waits = durable(oriented(edges) if waits is None else waits, "oriented")
    ids = waits.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    needs = waits.groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("need"))
    state = durable(
        ids.join(needs, "id", "left").select(
            "id", F.coalesce("need", F.lit(0)).alias("need"), F.array().cast("array<int>").alias("taken"),
            F.lit(None).cast("int").alias("color"), F.lit(False).alias("fresh"),
        ),
        "colors",
    )
    while True:
        ready = F.col("color").isNull() & (F.col("need") == 0)
        nxt = durable(
            state.withColumn("fresh", ready).withColumn("color", F.when(ready, smallest_gap("taken")).otherwise(F.col("color"))), "colors"
        )
        discard(state)
        fresh = nxt.filter("fresh").select(F.col("id").alias("src"), "color")
        count = fresh.count()
        if not count:
            discard(waits)
            return nxt.select("id", "color")
        if trace is not None:
            trace.improved.append(count)
        told = waits.join(fresh, "src").groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("n"), F.collect_set("color").alias("more"))
        state = nxt.join(told, "id", "left").select(
            "id", (F.col("need") - F.coalesce("n", F.lit(0))).alias("need"),
            F.when(F.col("more").isNull(), F.col("taken")).otherwise(F.array_union("taken", "more")).alias("taken"), "color", "fresh",
        )


def color_speculative(edges: DataFrame, trace: Relaxations | None = None, seed: int = 42) -> DataFrame:
    """(id, color): all vertices guess at once; of two equal neighbours the one with the larger draw of the round guesses again.

    A loser draws among the smallest free colours, as many as it lost to and one
    more, so that losers beside each other come apart; no colour is over the degree.
    """
    both = durable(symmetric(edges.select("src", "dst")).filter("src <> dst"), "both_ways")
    state = durable(both.select(F.col("src").alias("id")).distinct().select("id", F.lit(0).alias("color")), "colors")

    def drawn(i: int, column: str) -> Column:
        return F.struct(hash_number(F.concat_ws("|", F.lit(str(seed + i)), F.col(column).cast("string"))), F.col(column))

    for i in itertools.count():
        mine = both.join(state.select(F.col("id").alias("src"), F.col("color").alias("own")), "src").join(state.select(F.col("id").alias("dst"), F.col("color").alias("other")), "dst")
        lost = (F.col("own") == F.col("other")) & (drawn(i, "dst") < drawn(i, "src"))
        clash = mine.groupBy(F.col("src").alias("id")).agg(F.count_if(lost).alias("clashes"), F.collect_set("other").alias("taken"), F.count(F.lit(1)).alias("deg"))
        losers = durable(clash.filter("clashes > 0"), "losers")
        count = losers.count()
        if trace is not None:
            trace.improved.append(count)
        if not count:
            discard(both, losers)
            return state
        free = F.array_except(F.sequence(F.lit(0).cast("int"), F.col("deg").cast("int")), F.col("taken"))
        among = F.least(F.size(free), F.col("clashes") + 1)
        pick = (hash_number(F.concat_ws("|", F.lit(f"guess{seed + i}"), F.col("id").cast("string"))) % among + 1).cast("int")
        again = losers.select("id", F.element_at(F.array_sort(free), pick).alias("guess"))
        nxt = durable(state.join(again, "id", "left").select("id", F.coalesce("guess", "color").alias("color")), "colors")
        discard(state, losers)
        state = nxt


def color_by_blocks(edges: DataFrame, n: int, **flags) -> DataFrame:
    """(id, color): the same colours block by block; a vertex lies with all that it waits for."""
    from lockgraph.plans import fixpoint, partition

    return fixpoint.run_blocks(fixpoint.Coloring(), partition.one_d_cut(oriented(edges), n), **flags)


#: Bands that may be coloured together, and tasks that share the edges of one.
REACH, SHARES = 64, 8


def runs_of_bands(inner: dict[tuple[int, int], int], n: int, most: int) -> list[tuple[int, int]]:
    """(first, last) of runs of bands that have ``most`` edges among themselves, from the edges by bands of their (later, earlier) end.

    A band with more than that is a run of its own.
    """
    runs, first, held = [], 0, 0
    for b in range(n):
        more = sum(inner.get((b, a), 0) for a in range(first, b + 1))
        if b > first and (held + more > most or b - first == REACH):
            runs.append((first, b - 1))
            first, held, more = b, 0, inner.get((b, b), 0)
        held += more
    return [*runs, (first, n - 1)]


def color_in_order(names, src, dst, taken):
    """The colours of ``names`` (ascending), one after the other: the smallest that neither ``taken`` nor a neighbour before has."""
    import numpy as np

    order = np.argsort(dst, kind="stable")
    before = np.searchsorted(names, src[order])
    cuts = np.append(np.searchsorted(dst[order], names), len(order)).tolist()
    colors = np.zeros(len(names), dtype=np.int32)
    for v, known in enumerate(taken):
        used = np.concatenate((known, colors[before[cuts[v] : cuts[v + 1]]])).astype(np.int32)
        seen = np.zeros(len(used) + 1, dtype=bool)
        seen[used[used <= len(used)]] = True
        colors[v] = seen.argmin()
    return colors


def color_by_bands(pairs: DataFrame, n: int, trace: Relaxations | None = None, most: int | None = None) -> DataFrame:
    """(id, color): the same colours, a band of the order of priority after the other.

    ``pairs`` has each two neighbours once, whichever way round, and no
    self-loops.  Bands have an n-th of all edge ends each, so an n-th of the
    edges lies inside one at the most; bands with ``most`` edges among them are
    joined to a run.  A run's vertices hear the colours of earlier runs by a
    join, and one task colours what is left, the edges inside the run, in order.
    So rounds are runs, n at the most, however long vertices wait for each
    other in a row, and each edge goes into one run.
    """
    import pandas as pd

    from lockgraph.plans import fixpoint

    spark = pairs.sparkSession
    most = most or fixpoint.BLOCK_BYTES // fixpoint.EDGE_BYTES
    degrees = durable(pairs.select(F.explode(F.array("src", "dst")).alias("id")).groupBy("id").agg(F.count(F.lit(1)).alias("deg")), "degrees")
    share = max(1, math.ceil((degrees.agg(F.sum("deg")).first()[0] or 0) / n))
    placed, _ = ranked(degrees, F.desc("deg"), hash_number(F.col("id").cast("string")), "id")
    banded = running_sum(placed, "deg").select("id", "pos", F.expr(f"before div {share}").cast("int").alias("band"))
    order = durable(banded.repartition("band"), "order", ["band"])
    low, high = (order.select(F.col("id").alias(end), F.struct("pos", "band").alias(f"{end}_at")) for end in ("src", "dst"))
    ends = pairs.join(low, "src").join(high, "dst").select(F.least("src_at", "dst_at").alias("a"), F.greatest("src_at", "dst_at").alias("b"))
    waits = ends.select(F.col("a.pos").alias("src"), F.col("b.pos").alias("dst"), F.col("a.band").alias("src_band"), F.col("b.band").alias("band"))
    waits = durable(waits.repartition("band", F.col("src") % SHARES), "oriented", ["band"])
    near = waits.filter(F.col("src_band") > F.col("band") - REACH).groupBy("band", "src_band").count()  # REACH rows a band at the most
    runs = runs_of_bands({(r[0], r[1]): r[2] for r in near.collect()}, n, most)

    def kernel(key: tuple, edges: pd.DataFrame, mine: pd.DataFrame) -> pd.DataFrame:
        mine = mine.sort_values("dst")
        names = mine["dst"].to_numpy()
        return pd.DataFrame({"pos": names, "color": color_in_order(names, edges["src"].to_numpy(), edges["dst"].to_numpy(), mine["taken"])})

    done: list[DataFrame] = []
    for first, last in runs:
        edges = waits.filter(F.col("band").between(first, last))
        heard = order.filter(F.col("band").between(first, last)).select(F.col("pos").alias("dst"), F.lit(None).cast("int").alias("color"))
        if done:
            known = spark.read.schema(done[0].schema).parquet(*[d._durable_path for d in done])
            heard = heard.unionByName(edges.filter(F.col("src_band") < first).join(known.withColumnRenamed("pos", "src"), "src").select("dst", "color"))
        taken = heard.groupBy("dst").agg(F.collect_set("color").alias("taken")).withColumn("run", F.lit(first))
        inside = edges.filter(F.col("src_band") >= first).select("src", "dst", F.lit(first).alias("run"))
        done.append(durable(inside.groupBy("run").cogroup(taken.groupBy("run")).applyInPandas(kernel, "pos long, color int"), "colors"))
        if trace is not None:
            trace.improved.append(done[-1].count())
    known = spark.read.schema(done[0].schema).parquet(*[d._durable_path for d in done])
    out = durable(order.join(known, "pos").select("id", "color"), "answer")
    discard(degrees, order, waits, *done)
    return out
