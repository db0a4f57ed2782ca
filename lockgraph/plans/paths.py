"""Shortest paths: frontier relaxation, buckets, hops, many sources, routes, min-plus squaring.

Only vertices whose distance fell are joined with the edges; a lower distance
replaces an old one by ``min``.  ``pred`` is the smallest id among the best
predecessors.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable


@dataclass
class Relaxations:
    """Improved vertices and scanned edges of each round."""

    improved: list[int] = field(default_factory=list)

    @property
    def rounds(self) -> int:
        return len(self.improved)


def sssp(edges: DataFrame, sources: DataFrame, bucket: int | None = None, trace: Relaxations | None = None) -> DataFrame:
    """(source, id, dist, pred) of every vertex that a source reaches.

    ``sources`` has id; all sources run at once, keyed by (source, id).  With
    ``bucket`` only the frontier within one bucket of the lowest open distance
    is relaxed in a round, which wastes fewer relaxations on weighted graphs.
    """
    edges = durable(edges.select("src", "dst", "weight"), "weighted_edges")
    start = sources.select(F.col("id").alias("source"), "id", F.lit(0).cast("long").alias("dist"), F.lit(None).cast("long").alias("pred"))
    state = durable(start.withColumn("open", F.lit(True)), "dist")
    while True:
        frontier = state.filter("open")
        if bucket is not None:
            low = frontier.agg(F.min("dist")).first()[0]
            if low is None:
                break
            frontier = frontier.filter(F.col("dist") < (low // bucket + 1) * bucket)
        step = frontier.select("source", F.col("id").alias("src"), "dist").join(edges, "src")
        offers = step.groupBy("source", F.col("dst").alias("id")).agg(
            F.min(F.struct((F.col("dist") + F.col("weight")).alias("dist"), F.col("src").alias("pred"))).alias("o")
        )
        done = frontier.select("source", "id", F.lit(True).alias("done"))
        merged = (
            state.join(offers, ["source", "id"], "full").join(done, ["source", "id"], "left")
            .withColumn("better", F.col("o").isNotNull() & (F.col("dist").isNull() | (F.col("o.dist") < F.col("dist"))))
            .withColumn("same", F.col("o.dist") == F.col("dist"))
            .select(
                "source", "id",
                F.when(F.col("better"), F.col("o.dist")).otherwise(F.col("dist")).alias("dist"),
                F.when(F.col("better"), F.col("o.pred"))
                .when(F.col("same") & F.col("pred").isNotNull(), F.least("pred", "o.pred")).otherwise(F.col("pred")).alias("pred"),
                (F.col("better") | (F.coalesce("open", F.lit(False)) & F.col("done").isNull())).alias("open"),
            )
        )
        state = durable(merged, "dist")
        still = state.filter("open").count()
        if trace is not None:
            trace.improved.append(still)
        if not still:
            break
    return state.select("source", "id", "dist", "pred")


def bfs(edges: DataFrame, source: int | DataFrame, trace: Relaxations | None = None) -> DataFrame:
    """(id, dist) in hops; the frontier is what an anti-join with the visited leaves."""
    spark = edges.sparkSession
    edges = durable(edges.select("src", "dst"), "hop_edges")
    seen = spark.createDataFrame([(source,)], "id long") if isinstance(source, int) else source.select("id")
    seen = durable(seen.withColumn("dist", F.lit(0).cast("long")), "seen")
    level = 0
    while True:
        frontier = seen.filter(F.col("dist") == level).select(F.col("id").alias("src"))
        fresh = frontier.join(edges, "src").select(F.col("dst").alias("id")).distinct().join(seen.select("id"), "id", "left_anti")
        level += 1
        fresh = durable(fresh.withColumn("dist", F.lit(level).cast("long")), "frontier")
        found = fresh.count()
        if trace is not None:
            trace.improved.append(found)
        if not found:
            return seen
        seen = seen.unionByName(fresh)
        if level % 8 == 0:
            seen = durable(seen, "seen")


def chosen_sources(ids: DataFrame, k: int, seed: int = 42) -> DataFrame:
    """The ``k`` ids with the smallest hash: random, and the same on every run."""
    return ids.orderBy(F.md5(F.concat_ws("|", F.lit(str(seed)), F.col("id").cast("string")).cast("binary")), "id").limit(k)


def route(edges: DataFrame, source: int, target: int) -> DataFrame:
    """(step, id, dist) of a shortest path, the one over the smallest predecessors.

    Predecessor pointers are doubled: each round the known part of the way back
    is led on by jumps twice as long, so a path of n steps takes log n rounds.
    """
    spark = edges.sparkSession
    reached = durable(sssp(edges, spark.createDataFrame([(source,)], "id long")), "reached")
    jump = reached.filter("pred IS NOT NULL").select("id", F.col("pred").alias("to"))
    way = reached.filter(F.col("id") == target).select("id", F.lit(0).cast("long").alias("back"))
    length = 1
    while True:
        further = durable(way.join(jump, "id").select(F.col("to").alias("id"), (F.col("back") + length).alias("back")), "way")
        if not further.limit(1).count():
            break
        way = way.unionByName(further)
        jump = durable(jump.join(jump.select(F.col("id").alias("to"), F.col("to").alias("then")), "to").select("id", F.col("then").alias("to")), "jumps")
        length *= 2
    whole = way.agg(F.max("back").alias("most"))  # one row
    steps = way.crossJoin(F.broadcast(whole)).select((F.col("most") - F.col("back")).cast("int").alias("step"), "id")
    return steps.join(reached.select("id", "dist"), "id").select("step", "id", "dist")


def mean_distance(edges: DataFrame, samples: int = 10, seed: int = 42) -> DataFrame:
    """(pairs, hops, mean): hops from ``samples`` chosen sources to all that they reach, themselves left out."""
    ids = edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()
    reached = sssp(edges.select("src", "dst", F.lit(1).cast("long").alias("weight")), chosen_sources(ids, samples, seed)).filter("dist > 0")
    total = reached.agg(F.count(F.lit(1)).alias("pairs"), F.coalesce(F.sum("dist"), F.lit(0)).alias("hops"))
    return total.select("pairs", "hops", F.round(F.col("hops") / F.col("pairs"), 6).alias("mean"))


def bfs_sample(edges: DataFrame, source: int | DataFrame, most: int) -> DataFrame:
    """(src, dst): the edges among the first ``most`` vertices that a search from ``source`` meets, smaller ids first in a level."""
    from lockgraph.functions.ranking import ranked

    placed, _ = ranked(bfs(edges.select("src", "dst"), source), "dist", "id")
    kept = durable(placed.filter(F.col("pos") < most).select("id"), "sampled")
    return edges.select("src", "dst").join(kept.withColumnRenamed("id", "src"), "src", "left_semi").join(kept.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")


def all_pairs(edges: DataFrame) -> DataFrame:
    """(src, dst, dist) by min-plus squaring; paths double in length each round.  For small graphs."""
    now = durable(edges.select("src", "dst", F.col("weight").alias("dist")), "pairs")
    ends = edges.select(F.explode(F.array("src", "dst")).alias("src")).distinct()
    now = durable(now.unionByName(ends.select("src", F.col("src").alias("dst"), F.lit(0).cast("long").alias("dist"))).groupBy("src", "dst").agg(F.min("dist").alias("dist")), "pairs")
    while True:
        left = now.select("src", F.col("dst").alias("mid"), F.col("dist").alias("a"))
        right = now.select(F.col("src").alias("mid"), "dst", F.col("dist").alias("b"))
        nxt = durable(left.join(right, "mid").groupBy("src", "dst").agg(F.min(F.col("a") + F.col("b")).alias("dist")), "pairs")
        same = nxt.join(now, ["src", "dst", "dist"]).count()
        if same == nxt.count():
            return nxt
        now = nxt
