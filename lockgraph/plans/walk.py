"""Random walks: one walker per vertex, drawn by hash, so every run walks alike.

Neighbours are rows (vertex, rank), so a hub's are dealt out like any others, and
a step is one join of walkers with the rank they drew, no message per edge.  A
walker without a way out stays.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import discard, durable
from lockgraph.functions.ranking import ranked, running_sum
from lockgraph.sources.graphs import hash_number, vertices


def draw(walker: str, step: int, seed: int) -> Column:
    return hash_number(F.concat_ws("|", F.lit(str(seed)), F.col(walker).cast("string"), F.lit(str(step))))


def ranked_neighbours(edges: DataFrame) -> DataFrame:
    """(src, dst, at, deg): neighbours numbered from 0 in ascending order.

    Numbers come from a global order, less the first of each vertex, so that no
    task holds all neighbours of a hub.
    """
    placed, _ = ranked(edges.select("src", "dst").distinct(), "src", "dst")
    placed = durable(placed, "placed")
    per = placed.groupBy("src").agg(F.min("pos").alias("first"), F.count(F.lit(1)).alias("deg"))
    return placed.join(per, "src").select("src", "dst", (F.col("pos") - F.col("first")).alias("at"), "deg")


def degrees_of(out: DataFrame) -> DataFrame:
    return out.filter("at = 0").select(F.col("src").alias("pos"), "deg")


def random_walk(edges: DataFrame, steps: int = 5, seed: int = 42) -> DataFrame:
    """(walker, step, pos) for step 0 to ``steps``."""
    out = durable(ranked_neighbours(edges), "neighbours")
    degrees = durable(degrees_of(out), "degrees")
    to = out.select(F.col("src").alias("pos"), "at", F.col("dst").alias("next"))
    now = durable(vertices(edges).select(F.col("id").alias("walker"), F.lit(0).alias("step"), F.col("id").alias("pos")), "walk")
    done = now
    for i in range(1, steps + 1):
        drawn = now.join(degrees, "pos", "left").withColumn("at", draw("walker", i, seed) % F.col("deg"))
        now = durable(drawn.join(to, ["pos", "at"], "left").select("walker", F.lit(i).alias("step"), F.coalesce("next", "pos").alias("pos")), "walk")
        done = done.unionByName(now)
    discard(out, degrees)
    return done


def end_distribution(walks: DataFrame) -> DataFrame:
    """(pos, walkers): where walkers stand after their last step."""
    last = walks.agg(F.max("step").alias("step"))  # one row
    return walks.join(F.broadcast(last), "step", "left_semi").groupBy("pos").agg(F.count(F.lit(1)).alias("walkers"))


def weighted_walk(edges: DataFrame, steps: int = 5, seed: int = 42) -> DataFrame:
    """As ``random_walk``, an edge as likely as its weight: the draw falls into [low, high) of prefix sums.

    The prefix sums of a vertex are cut into as many equal buckets as it has
    edges; an edge has a row in each bucket that it reaches into, at most two an
    edge on average, and a walker meets the rows of the bucket that it drew.
    """
    flat = edges.groupBy("src", "dst").agg(F.sum("weight").alias("weight"))
    placed, _ = ranked(flat, "src", "dst")
    placed = durable(running_sum(placed, "weight"), "placed")
    per = placed.groupBy("src").agg(F.min("before").alias("first"), F.sum("weight").alias("total"), F.count(F.lit(1)).alias("deg"))
    per = durable(per.withColumn("width", F.ceil(F.col("total") / F.col("deg")).cast("long")), "totals")
    low = F.col("before") - F.col("first")
    spans = placed.join(per, "src").select("src", "dst", low.alias("lo"), (low + F.col("weight")).alias("hi"), "width")
    reach = F.sequence(F.expr("lo div width"), F.expr("(hi - 1) div width"))
    to = durable(spans.filter("hi > lo").select(F.col("src").alias("pos"), F.explode(reach).alias("bucket"), "lo", "hi", F.col("dst").alias("next")), "spans")
    totals = per.select(F.col("src").alias("pos"), "total", "width")
    now = durable(vertices(edges).select(F.col("id").alias("walker"), F.lit(0).alias("step"), F.col("id").alias("pos")), "walk")
    done = now
    for i in range(1, steps + 1):
        drawn = now.join(totals, "pos", "left").withColumn("x", draw("walker", i, seed) % F.col("total")).withColumn("bucket", F.expr("x div width"))
        hit = drawn.join(to, ["pos", "bucket"]).filter("x >= lo AND x < hi").select("walker", "next")
        now = durable(now.select("walker", "pos").join(hit, "walker", "left").select("walker", F.lit(i).alias("step"), F.coalesce("next", "pos").alias("pos")), "walk")
        done = done.unionByName(now)
    return done


def compose_walk(edges: DataFrame, power: int = 2, seed: int = 42) -> DataFrame:
    """(id, pos): where 2**power steps lead when every vertex has one fixed way out.

    Step maps are joined with themselves, so steps double with each join.
    Walkers that meet stay together: use it where they need not be independent.
    """
    out = durable(ranked_neighbours(edges), "neighbours")
    chosen = out.filter(draw("src", 1, seed) % F.col("deg") == F.col("at")).select(F.col("src").alias("id"), F.col("dst").alias("to"))
    step = durable(vertices(edges).join(chosen, "id", "left").select("id", F.coalesce("to", "id").alias("pos")), "step_map")
    for _ in range(power):
        after = step.select(F.col("id").alias("pos"), F.col("pos").alias("then"))
        step = durable(step.join(after, "pos").select("id", F.col("then").alias("pos")), "step_map")
    return step


def walk_by_blocks(edges: DataFrame, n: int, steps: int = 5, seed: int = 42, one_hop: bool = False, most_walkers: int = 1 << 20, metrics=None) -> DataFrame:
    """(walker, step, pos): walkers go on inside their block until they leave it, then are handed over.

    A block owns the vertices of a hash and all their ways out.  Walkers of a
    block are dealt to tasks of at most about ``most_walkers``, each with the
    block's edges.  ``one_hop`` hands over after every step.
    """
    import pandas as pd

    def owner(column: str) -> Column:
        return F.pmod(hash_number(F.col(column).cast("string")), F.lit(n)).cast("int")

    out = ranked_neighbours(edges).select(owner("src").alias("block"), "src", "dst", "at")
    out = durable(out, "neighbours", partition_by=["block"])
    sizes = {r[0]: r[1] for r in out.groupBy("block").count().collect()}
    draws = F.array(*[draw("walker", i, seed) for i in range(1, steps + 1)])
    now = vertices(edges).select(F.col("id").alias("walker"), F.lit(0).alias("step"), F.col("id").alias("pos")).withColumn("draws", draws)
    now = durable(now.withColumn("block", owner("pos")), "walkers")
    done = now.select("walker", "step", "pos")

    def go(key: tuple, ways: pd.DataFrame, walkers: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        ways = ways.sort_values(["src", "at"])
        owned, first, degree = np.unique(ways["src"].to_numpy(), return_index=True, return_counts=True)
        to = ways["dst"].to_numpy()
        walker, step, pos = (walkers[c].to_numpy() for c in ("walker", "step", "pos"))
        drawn = np.stack(walkers["draws"].to_list()) if len(walkers) else np.empty((0, steps), dtype=np.int64)
        live = step < steps
        made = []
        while live.any():
            at = np.searchsorted(owned, pos[live])
            at = np.minimum(at, max(len(owned) - 1, 0))
            found = owned[at] == pos[live] if len(owned) else np.zeros(live.sum(), dtype=bool)
            here = np.flatnonzero(live)
            pick = drawn[here, step[here]]
            nxt = pos[here].copy()
            if len(owned):
                way = first[at] + pick % degree[at]
                nxt = np.where(found, to[np.minimum(way, len(to) - 1)], nxt)
            pos, step = pos.copy(), step.copy()
            pos[here], step[here] = nxt, step[here] + 1
            made.append(pd.DataFrame({"walker": walker[here], "step": step[here], "pos": nxt}))
            stays = np.isin(nxt, owned) | ~found  # one that has no way out stays for good, wherever it is
            live = live.copy()
            live[here] = stays & (step[here] < steps) & (not one_hop)
        return pd.concat(made) if made else pd.DataFrame({"walker": [], "step": [], "pos": []}).astype("int64")

    while True:
        live = now.filter(F.col("step") < steps)
        counts = {r[0]: r[1] for r in live.groupBy("block").count().collect()}
        if not counts:
            discard(out)
            return done
        table = now.sparkSession.createDataFrame([(b, -(-c // most_walkers)) for b, c in counts.items()], "block int, parts int")
        dealt = live.join(F.broadcast(table), "block").withColumn("part", F.pmod(F.xxhash64("walker"), F.col("parts")).cast("int"))
        dealt = dealt.select(*[F.col(c).alias(c) for c in ("block", "part", "walker", "step", "pos", "draws")])  # columns of its own
        ways = out.filter(F.col("block").isin(list(counts))).join(F.broadcast(table), "block").withColumn("part", F.explode(F.sequence(F.lit(0), F.col("parts").cast("int") - 1)))
        if metrics is not None:
            metrics.note(active_blocks=len(counts), changed=sum(counts.values()), edges_read=sum(sizes.get(b, 0) for b in counts))
        steps_made = ways.groupBy("block", "part").cogroup(dealt.groupBy("block", "part")).applyInPandas(go, "walker long, step int, pos long")
        steps_made = durable(steps_made, "steps")
        done = done.unionByName(steps_made)
        last = steps_made.groupBy("walker").agg(F.max(F.struct("step", "pos")).alias("m")).select("walker", "m.step", "m.pos")
        nxt = last.withColumn("draws", draws).withColumn("block", owner("pos"))
        now = durable(nxt, "walkers")
