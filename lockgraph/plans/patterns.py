"""Subgraph counting and matching: stars, paths, wedges, triangles, simulation.

Paths are counted, never listed: each hop sums the counts by end vertex before
the next join.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.sources.graphs import symmetric, vertices


def degrees(edges: DataFrame) -> DataFrame:
    return edges.groupBy(F.col("src").alias("id")).agg(F.count_distinct("dst").alias("deg"))


def count_stars(edges: DataFrame, k: int) -> DataFrame:
    """(k, stars): vertices with at least ``k`` distinct out-neighbours."""
    return degrees(edges).filter(F.col("deg") >= k).agg(F.count(F.lit(1)).alias("stars")).select(F.lit(k).alias("k"), "stars")


def count_star_embeddings(edges: DataFrame, k: int) -> DataFrame:
    """(k, embeddings): ways to choose ``k`` out-neighbours, summed over vertices."""
    choose = F.lit(1).cast("decimal(38,0)")
    for i in range(k):
        choose = (choose * (F.col("deg") - i).cast("decimal(10,0)")).cast("decimal(38,0)")
    factorial = 1
    for i in range(2, k + 1):
        factorial *= i
    per = degrees(edges).filter(F.col("deg") >= k).select(choose.alias("c"))
    return per.agg(F.coalesce(F.sum("c"), F.lit(0)).alias("s")).select(F.lit(k).alias("k"), F.expr(f"cast(s div {factorial} as bigint)").alias("embeddings"))


def count_paths(edges: DataFrame, k: int) -> DataFrame:
    """(k, paths): walks of ``k`` directed edges."""
    links = durable(edges.select("src", "dst").distinct(), "links")
    now = links.groupBy(F.col("dst").alias("src")).agg(F.count(F.lit(1)).alias("n"))
    for _ in range(k - 1):
        now = now.join(links, "src").groupBy(F.col("dst").alias("src")).agg(F.sum("n").alias("n"))
    return now.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("paths")).select(F.lit(k).alias("k"), "paths")


def count_simple_paths(edges: DataFrame, k: int) -> DataFrame:
    """(k, paths): paths of ``k`` directed edges whose vertices all differ."""
    links = durable(edges.filter("src <> dst").select("src", "dst").distinct(), "links")
    now = links.select(F.col("src").alias("v0"), F.col("dst").alias("v1"))
    for i in range(1, k):
        nxt = links.select(F.col("src").alias(f"v{i}"), F.col("dst").alias(f"v{i + 1}"))
        now = now.join(nxt, f"v{i}")
        for j in range(i):
            now = now.filter(F.col(f"v{i + 1}") != F.col(f"v{j}"))
    return now.agg(F.count(F.lit(1)).alias("paths")).select(F.lit(k).alias("k"), "paths")


def count_wedges(edges: DataFrame) -> DataFrame:
    """(wedges): pairs of neighbours of a vertex, in closed form."""
    return degrees(symmetric(edges.select("src", "dst"))).agg(F.coalesce(F.sum(F.expr("deg * (deg - 1) div 2")), F.lit(0)).alias("wedges"))


def triangles(edges: DataFrame) -> DataFrame:
    """(a, b, c) of each triangle; edges point to the end of higher degree, so hubs fan out little."""
    both = symmetric(edges.select("src", "dst"))
    deg = degrees(both)
    own = both.join(deg.select(F.col("id").alias("src"), F.col("deg").alias("d1")), "src").join(deg.select(F.col("id").alias("dst"), F.col("deg").alias("d2")), "dst")
    up = durable(own.filter("d1 < d2 OR (d1 = d2 AND src < dst)").select("src", "dst"), "upward")
    second = up.select("src", F.col("dst").alias("far"))
    wedge = up.join(second, "src").filter("dst <> far")
    closing = up.select(F.col("src").alias("dst"), F.col("dst").alias("far"))
    found = wedge.join(closing, ["dst", "far"])
    three = F.array_sort(F.array("src", "dst", "far"))
    return found.select(three.alias("t")).select(F.col("t")[0].alias("a"), F.col("t")[1].alias("b"), F.col("t")[2].alias("c"))


def simulate(edges: DataFrame, labels: DataFrame, pattern_labels: dict[str, str], pattern_edges: list[tuple[str, str]]) -> DataFrame:
    """(node, id): the largest graph simulation of a pattern.

    Starts with equal labels and drops a match whose vertex lacks a successor
    matched to a successor of its pattern node, until nothing changes.
    """
    spark = edges.sparkSession
    nodes = spark.createDataFrame(list(pattern_labels.items()), "node string, label string")
    match = durable(labels.join(F.broadcast(nodes), "label").select("node", "id"), "simulation")
    links = durable(edges.select("src", "dst").distinct(), "links")
    while True:
        nxt = match
        for a, b in pattern_edges:
            ends = match.filter(F.col("node") == b).select(F.col("id").alias("dst"))
            ok = links.join(ends, "dst", "left_semi").select(F.col("src").alias("id")).distinct()
            stay = nxt.filter(F.col("node") == a).join(ok, "id", "left_semi").select("node", "id")
            nxt = nxt.filter(F.col("node") != a).unionByName(stay)
        nxt = durable(nxt, "simulation")
        if nxt.count() == match.count():
            return nxt
        match = nxt


def neighbour_overlap(edges: DataFrame) -> DataFrame:
    """(src, dst, common, jaccard) of linked pairs: a common neighbour closes a triangle over the pair.

    Triangles fan out from their ends of low degree, so no list of a hub's neighbours is ever held.
    """
    both = durable(symmetric(edges.select("src", "dst")).filter("src <> dst"), "both_ways")
    deg = degrees(both)
    sides = F.explode(F.array(F.struct("a", "b"), F.struct("a", F.col("c").alias("b")), F.struct(F.col("b").alias("a"), F.col("c").alias("b"))))
    common = triangles(both).select(sides.alias("p")).groupBy(F.col("p.a").alias("src"), F.col("p.b").alias("dst")).agg(F.count(F.lit(1)).alias("n"))
    pairs = both.filter("src < dst").join(common, ["src", "dst"], "left").withColumn("common", F.coalesce("n", F.lit(0)))
    ends = pairs.join(deg.select(F.col("id").alias("src"), F.col("deg").alias("d1")), "src").join(deg.select(F.col("id").alias("dst"), F.col("deg").alias("d2")), "dst")
    return ends.select("src", "dst", "common", F.round(F.col("common") / (F.col("d1") + F.col("d2") - F.col("common")), 6).alias("jaccard"))


def isolated(all_ids: DataFrame, edges: DataFrame) -> DataFrame:
    return all_ids.join(vertices(edges), "id", "left_anti")
