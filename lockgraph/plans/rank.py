"""Page ranking by power iteration and by residual push.

The fixed-point form counts in units of 1/SCALE with floor division, so sums do
not depend on their order and two engines agree to the last digit.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.sources.graphs import vertices

SCALE, DAMPING_PERCENT, ITERATIONS = 10**12, 85, 10
#: Iterations between two cuts of the lineage.
CUT_EVERY = 5


def pagerank(edges: DataFrame, iterations: int = ITERATIONS, damping: int = DAMPING_PERCENT, blocks: str | None = None) -> DataFrame:
    """(id, rank) in units of 1/SCALE.  With ``blocks`` (a column of ``edges``) a
    block's shares are summed before they are exchanged; the sums are the same."""
    links = durable(edges.select("src", "dst", *([blocks] if blocks else [])).distinct(), "links")
    ids = durable(vertices(links), "ids")
    n = ids.count()
    if not n:
        return ids.withColumn("rank", F.lit(0).cast("long"))
    degrees = links.groupBy("src").agg(F.count_distinct("dst").alias("deg"))
    out = durable(links.join(degrees, "src"), "out_links")
    base = (100 - damping) * SCALE // 100 // n
    rank = ids.withColumn("rank", F.lit(SCALE // n).cast("long"))
    for i in range(iterations):
        share = out.join(rank.withColumnRenamed("id", "src"), "src").withColumn("share", F.expr("rank div deg"))
        if blocks:
            share = share.groupBy(blocks, "dst").agg(F.sum("share").alias("share"))
        sums = share.groupBy(F.col("dst").alias("id")).agg(F.sum("share").alias("total"))
        rank = ids.join(sums, "id", "left").select(
            "id", (F.lit(base) + F.expr(f"(coalesce(total, 0) * {damping}) div 100")).cast("long").alias("rank")
        )
        if (i + 1) % CUT_EVERY == 0:
            rank = durable(rank, "rank")
    return rank


def pagerank_double(
    edges: DataFrame, damping: float = 0.85, iterations: int = ITERATIONS, tolerance: float | None = None,
    dangling: bool = False, personal: DataFrame | None = None,
) -> DataFrame:
    """(id, rank) as DOUBLE.  ``dangling`` deals the mass of sinks out again;
    ``personal`` (id) restarts there alone; ``tolerance`` stops on the largest change."""
    links = durable(edges.select("src", "dst").distinct(), "links")
    ids = vertices(links)
    if personal is None:
        start = durable(ids.crossJoin(F.broadcast(ids.agg((1.0 / F.count(F.lit(1))).alias("restart")))), "start")
    else:
        chosen = personal.select("id").distinct()
        each = chosen.crossJoin(F.broadcast(chosen.agg((1.0 / F.count(F.lit(1))).alias("restart"))))
        start = durable(ids.join(each, "id", "left").select("id", F.coalesce("restart", F.lit(0.0)).alias("restart")), "start")
    out = durable(links.join(links.groupBy("src").agg(F.count(F.lit(1)).alias("deg")), "src"), "out_links")
    rank = start.select("id", F.col("restart").alias("rank"))
    for _ in range(iterations):
        sums = out.join(rank.withColumnRenamed("id", "src"), "src").groupBy(F.col("dst").alias("id")).agg(F.sum(F.col("rank") / F.col("deg")).alias("total"))
        kept = 0.0
        if dangling:
            sinks = rank.join(links.select(F.col("src").alias("id")).distinct(), "id", "left_anti")
            kept = sinks.agg(F.sum("rank")).first()[0] or 0.0
        nxt = start.join(sums, "id", "left").select(
            "id", ((1 - damping) * F.col("restart") + damping * (F.coalesce("total", F.lit(0.0)) + kept * F.col("restart"))).alias("rank")
        )
        nxt = durable(nxt, "rank")
        if tolerance is not None:
            change = nxt.join(rank.withColumnRenamed("rank", "was"), "id").agg(F.max(F.abs(F.col("rank") - F.col("was")))).first()[0]
            if change is None or change <= tolerance:
                return nxt
        rank = nxt
    return rank


def pagerank_push(edges: DataFrame, damping: float = 0.85, least: float = 1e-6, most_rounds: int = 10_000) -> DataFrame:
    """(id, rank): only vertices with a residual over ``least`` / number of vertices pass it on.

    Runs until there is none; raises if ``most_rounds`` do not get there."""
    links = durable(edges.select("src", "dst").distinct(), "links")
    ids = durable(vertices(links), "ids")
    least = least / max(ids.count(), 1)
    out = durable(links.join(links.groupBy("src").agg(F.count(F.lit(1)).alias("deg")), "src"), "out_links")
    start = ids.crossJoin(F.broadcast(ids.agg((1.0 / F.count(F.lit(1))).alias("one"))))
    state = durable(start.select("id", F.lit(0.0).alias("rank"), ((1 - damping) * F.col("one")).alias("left")), "push")
    for _ in range(most_rounds):
        active = state.filter(F.col("left") > least)
        if not active.limit(1).count():
            return state.select("id", (F.col("rank") + F.col("left")).alias("rank"))
        given = active.select(F.col("id").alias("src"), "left").join(out, "src").groupBy(F.col("dst").alias("id")).agg((damping * F.sum(F.col("left") / F.col("deg"))).alias("more"))
        moved = F.col("left") > least
        state = durable(
            state.join(given, "id", "left").select(
                "id", F.when(moved, F.col("rank") + F.col("left")).otherwise(F.col("rank")).alias("rank"),
                (F.when(moved, 0.0).otherwise(F.col("left")) + F.coalesce("more", F.lit(0.0))).alias("left"),
            ),
            "push",
        )
    raise RuntimeError(f"residuals are still over the least after {most_rounds} rounds")
