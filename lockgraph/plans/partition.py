"""Cutting a graph into blocks: hash baselines, branches of a search tree, adjustment, quality.

``blocks`` is always edges with an INT column ``block``; every edge is in
exactly one block, vertices may be in several.
"""

from __future__ import annotations

import itertools

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lockgraph.functions.durable import discard, durable
from lockgraph.functions.ranking import ranked, running_sum
from lockgraph.plans.fixpoint import border_of
from lockgraph.sources.graphs import hash_number, symmetric


def _cell(column: str, n: int):
    return hash_number(F.col(column).cast("string")) % n


def one_d_cut(edges: DataFrame, n: int) -> DataFrame:
    """By the hash of the destination."""
    return edges.withColumn("block", _cell("dst", n).cast("int"))


def edge_cut(edges: DataFrame, n: int) -> DataFrame:
    """By the hash of the source: a vertex's out-edges stay together."""
    return edges.withColumn("block", _cell("src", n).cast("int"))


def grid_cut(edges: DataFrame, rows: int, columns: int) -> DataFrame:
    """A cell of a grid of source and destination hashes."""
    return edges.withColumn("block", (_cell("src", rows) * columns + _cell("dst", columns)).cast("int"))


def degree_cut(edges: DataFrame, n: int) -> DataFrame:
    """Vertex cut that splits hubs: by the hash of the end with the lower degree."""
    both = symmetric(edges.select("src", "dst")).groupBy("src").agg(F.count(F.lit(1)).alias("deg"))
    own = edges.join(both.select("src", F.col("deg").alias("d1")), "src").join(both.select(F.col("src").alias("dst"), F.col("deg").alias("d2")), "dst")
    low = F.when((F.col("d1") < F.col("d2")) | ((F.col("d1") == F.col("d2")) & (F.col("src") < F.col("dst"))), F.col("src")).otherwise(F.col("dst"))
    return own.withColumn("block", (hash_number(low.cast("string")) % n).cast("int")).select(*edges.columns, "block")


def partition_quality(blocks: DataFrame) -> DataFrame:
    """One row: blocks, edges, vertices, copies, border, replication (x 1e6), balance (x 1e6)."""
    sizes = blocks.groupBy("block").agg(F.count(F.lit(1)).alias("n"))
    per_block = sizes.agg(F.count(F.lit(1)).alias("blocks"), F.sum("n").alias("edges"), F.max("n").alias("most"))
    ends = blocks.select("block", F.explode(F.array("src", "dst")).alias("id")).distinct()
    copies = ends.groupBy("id").agg(F.count(F.lit(1)).alias("k"))
    per_vertex = copies.agg(F.count(F.lit(1)).alias("vertices"), F.sum("k").alias("copies"), F.count_if(F.col("k") > 1).alias("border"))
    # two one-row tables
    return per_block.crossJoin(per_vertex).select(
        "blocks", "edges", "vertices", "copies", "border",
        F.expr("copies * 1000000 div vertices").alias("replication_ppm"), F.expr("most * blocks * 1000000 div edges").alias("balance_ppm"),
    )


def block_graph(blocks: DataFrame) -> DataFrame:
    """(block_a, block_b, shared): blocks that share vertices, and how many."""
    pairs = border_of(blocks).select(F.explode("blocks").alias("block_a"), "blocks").select("block_a", F.explode("blocks").alias("block_b"))
    return pairs.filter("block_a < block_b").groupBy("block_a", "block_b").agg(F.count(F.lit(1)).alias("shared"))


def block_diameter(links: list[tuple[int, int]]) -> int:
    """Longest shortest path of the block graph (driver: a row per pair of blocks that share a vertex)."""
    around: dict[int, set[int]] = {}
    for a, b in links:
        around.setdefault(a, set()).add(b)
        around.setdefault(b, set()).add(a)
    longest = 0
    for start in around:
        seen, level, depth = {start}, [start], 0
        while level:
            level = [w for v in level for w in around[v] if w not in seen and not seen.add(w)]
            depth += bool(level)
        longest = max(longest, depth)
    return longest


#: Levels that one job searches.
HOPS = 3


def _search(both: DataFrame, roots: DataFrame, most_levels: int | None = None) -> DataFrame:
    """(part, id, branch, level) below the root of each part, all parts at once, ``HOPS`` levels a job.

    Of several shortest ways the one over the smallest branch counts.  ``both``
    has (part, src, dst) both ways round, ``roots`` (part, root).
    """
    start = both.join(roots, "part").filter("src = root").select("part", F.col("dst").alias("id"), F.col("dst").alias("branch"), F.lit(1).alias("level"))
    seen = durable(start, "seen")
    level, pieces = 1, [seen]
    while True:
        front, found = seen.filter(F.col("level") == level), []
        known = seen.select("part", "id").unionByName(roots.select("part", F.col("root").alias("id")))
        for hop in range(1, HOPS + 1):
            reached = front.select("part", F.col("id").alias("src"), "branch").join(both, ["part", "src"])
            front = (
                reached.groupBy("part", F.col("dst").alias("id")).agg(F.min("branch").alias("branch"))
                .join(known, ["part", "id"], "left_anti").withColumn("level", F.lit(level + hop))
            )
            found.append(front)
            known = known.unionByName(front.select("part", "id"))
        new = found[0]
        for f in found[1:]:
            new = new.unionByName(f)
        new = durable(new, "seen")
        level += HOPS
        furthest = new.agg(F.max("level")).first()[0]
        if most_levels is not None and (furthest or 0) > most_levels:
            raise RuntimeError(f"vertices lie beyond {most_levels} levels")
        if furthest is None or furthest < level:
            return seen.unionByName(new)
        pieces.append(new)
        seen = durable(seen.unionByName(new), "seen")
        discard(*pieces)
        pieces = [seen]


def bfs_branches(edges: DataFrame, root: int | None = None, most_levels: int | None = None) -> DataFrame:
    """(id, level, branch): branch = the root's neighbour below which a vertex hangs.

    Direction is ignored.  Without ``root`` it is the vertex of the highest
    degree, ties broken by a hash of the id (ids in order would make long paths
    unravel one vertex at a time).
    """
    both = durable(symmetric(edges.select("src", "dst")).filter("src <> dst").withColumn("part", F.lit("r")), "both_ways")
    if root is None:
        top = both.groupBy("src").agg(F.count(F.lit(1)).alias("deg")).orderBy(F.desc("deg"), hash_number(F.col("src").cast("string")), "src")
        root = top.first()["src"]
    roots = edges.sparkSession.createDataFrame([("r", root)], "part string, root long")
    return _search(both, roots, most_levels).select("id", "level", "branch")


#: Parts of up to so many edges are cut to the end by one task; larger ones are cut by all tasks together.
LOCAL_EDGES = 1 << 20


def _root_of(ids, degree) -> int:
    """Place of the highest degree; the highest MD5 of the id among equals, as text."""
    import hashlib

    import numpy as np

    top = np.flatnonzero(degree == degree.max())
    return int(max(top, key=lambda i: (hashlib.md5(str(ids[i]).encode()).hexdigest(), ids[i])))


def local_branches(src, dst, budget: int):
    """For each edge the branches it falls into, cut by cut: rows of (edge, depth, branch) as one list per depth.

    The same cuts as the search over tables makes, on arrays of one part.
    """
    import numpy as np

    found: list[list[int]] = [[] for _ in range(len(src))]
    todo = [np.arange(len(src))]
    while todo:
        part = todo.pop()
        if len(part) <= max(1, budget):
            continue
        ids, ends = np.unique(np.concatenate([src[part], dst[part]]), return_inverse=True)
        u, v = ends[: len(part)], ends[len(part) :]
        out = u != v
        both = np.unique(np.concatenate([np.stack([u[out], v[out]]), np.stack([v[out], u[out]])], axis=1), axis=1)
        if not both.shape[1]:
            continue  # self-loops of one vertex
        starts = np.searchsorted(both[0], np.arange(len(ids) + 1))
        root = _root_of(ids, np.diff(starts))
        far = len(ids)
        branch = np.full(len(ids), far)
        front = both[1][starts[root] : starts[root + 1]]
        branch[front] = front
        while len(front):
            width = starts[front + 1] - starts[front]
            at = np.repeat(starts[front] - np.concatenate([[0], np.cumsum(width)[:-1]]), width) + np.arange(width.sum())
            to, via = both[1][at], np.repeat(branch[front], width)
            new = (branch[to] == far) & (to != root)
            to, via = to[new], via[new]
            np.minimum.at(branch, to, via)
            front = np.unique(to)
        own = np.where(branch[u] != far, branch[u], branch[v])
        order = np.argsort(own, kind="stable")
        for piece in np.split(order, np.flatnonzero(np.diff(own[order])) + 1):
            label = int(ids[own[piece[0]]]) if own[piece[0]] != far else -1
            for i in part[piece].tolist():
                found[i].append(label)
            todo.append(part[piece])
    return found


def _below(part: str, branch: int) -> str:
    import hashlib

    return f"{hashlib.md5(part.encode()).hexdigest()[:12]}/{branch if branch >= 0 else '-'}"


def _cut_locally(parts: DataFrame, budget: int) -> DataFrame:
    """(src, dst, part): parts of bounded size, each cut to the end by one task."""
    import pandas as pd

    def kernel(key: tuple, pdf: pd.DataFrame) -> pd.DataFrame:
        names: dict[tuple, str] = {(): key[0]}

        def name(path: tuple) -> str:
            if path not in names:
                names[path] = _below(name(path[:-1]), path[-1])
            return names[path]

        cuts = local_branches(pdf["src"].to_numpy(), pdf["dst"].to_numpy(), budget)
        return pd.DataFrame({"src": pdf["src"], "dst": pdf["dst"], "part": [name(tuple(c)) for c in cuts]})

    return parts.groupBy("part").applyInPandas(kernel, "src long, dst long, part string")


def branch_decompose(edges: DataFrame, block_budget: int, most_depth: int | None = None, local_edges: int = LOCAL_EDGES) -> DataFrame:
    """Cut parts over ``block_budget`` edges at their vertex of highest degree, all parts at once.

    From the cut vertex of each part a search runs; an edge goes to the branch of
    its end that is not the cut vertex (its source, else its destination), so no
    edge is lost and none is doubled.  What a search does not reach is a part of
    its own.  Branches within the budget are parts of the answer, the others are
    cut again until none is left: a cut vertex never comes back, so there is an
    end.  Parts of up to ``local_edges`` are handed to one task each, which makes
    the same cuts on arrays.  With ``most_depth``, more cuts over tables raise.
    """
    work = durable(edges.select("src", "dst", F.lit("r").alias("part")), "parts")
    finished: list[DataFrame] = []
    for depth in itertools.count():
        sizes = durable(work.groupBy("part").agg(F.count(F.lit(1)).alias("n")), "part_sizes")
        large = sizes.filter(F.col("n") > max(1, block_budget, local_edges)).select("part")
        finished.append(durable(_cut_locally(work.join(large, "part", "left_anti"), block_budget), "done_parts"))
        if not large.limit(1).count():
            break
        if depth == most_depth:
            raise RuntimeError(f"parts are over the budget after {most_depth} cuts")
        work = durable(work.join(large, "part", "left_semi").select("src", "dst", "part"), "big_parts")
        way = F.array(F.struct("src", "dst"), F.struct(F.col("dst").alias("src"), F.col("src").alias("dst")))
        both = durable(work.filter("src <> dst").select("part", F.explode(way).alias("e")).select("part", "e.src", "e.dst").distinct(), "both_ways")
        degree = both.groupBy("part", "src").agg(F.count(F.lit(1)).alias("deg"))
        top = degree.groupBy("part").agg(F.max(F.struct("deg", F.md5(F.col("src").cast("string").cast("binary")), "src")).alias("m"))
        roots = durable(top.select("part", F.col("m.src").alias("root")), "roots")
        seen = durable(_search(both, roots), "searched")
        a = seen.select("part", F.col("id").alias("src"), F.col("branch").alias("ba"))
        b = seen.select("part", F.col("id").alias("dst"), F.col("branch").alias("bb"))
        named = F.concat_ws("/", F.substring(F.md5(F.col("part").cast("binary")), 1, 12), F.coalesce(F.coalesce("ba", "bb").cast("string"), F.lit("-")))
        nxt = durable(work.join(a, ["part", "src"], "left").join(b, ["part", "dst"], "left").select("src", "dst", named.alias("part")), "parts")
        discard(work, both, roots, seen, sizes)
        work = nxt
    out = finished[0]
    for f in finished[1:]:
        out = out.unionByName(f)
    return out


def number_blocks(parts: DataFrame) -> DataFrame:
    """``part`` (text) to ``block`` (0, 1, ...).  A row per part is numbered."""
    names, _ = ranked(parts.select("part").distinct(), "part", name="n")
    return parts.join(names, "part").select("src", "dst", F.col("n").cast("int").alias("block"))


def merge_small(parts: DataFrame, merge_below: int) -> DataFrame:
    """Parts with fewer than ``merge_below`` edges meet in blocks of that size to twice that size.

    Parts of one parent come together first: their names sort together, and a
    running sum over the sorted names is cut into equal lengths.  Blocks: (src, dst, block).
    """
    sizes = durable(parts.groupBy("part").agg(F.count(F.lit(1)).alias("n")), "part_sizes")
    placed, _ = ranked(sizes.filter(F.col("n") < merge_below), "part")
    summed = running_sum(durable(placed, "placed"), "n")
    into = F.concat(F.lit("~"), F.expr(f"`before` div {merge_below}").cast("string"))
    named = durable(summed.select("part", into.alias("into")), "merged_names")
    merged = parts.join(named, "part", "left").select("src", "dst", F.coalesce("into", "part").alias("part"))
    return number_blocks(merged)


def redistribute(blocks: DataFrame, passes: int = 1, block_budget: int | None = None) -> DataFrame:
    """Move an edge to another block of one of its ends where that saves copies of its ends.

    The gain of a move is what its ends stop to need in the old block less what
    they start to need in the new one.  Only two kinds of move gain: to a block
    that knows both ends, looked for among the blocks of the end that has fewer,
    and, where both ends have no other edge in their block, to any block of one of
    them.  A vertex takes part in one move a pass, so the moves of a pass do not
    touch each other and replicas never rise.  A block takes no more than its
    ``block_budget`` has room for.
    """
    for _ in range(passes):
        keyed = durable(blocks.select("src", "dst", "block", F.monotonically_increasing_id().alias("eid")), "keyed")
        uses = keyed.select("block", F.explode(F.array("src", "dst")).alias("id")).groupBy("id", "block").agg(F.count(F.lit(1)).alias("n"))
        uses = durable(uses, "uses")
        # The two highest blocks of a vertex: one of them is not the edge's own.
        spread = uses.groupBy("id").agg(F.count(F.lit(1)).alias("k"), F.slice(F.sort_array(F.collect_list("block"), asc=False), 1, 2).alias("high"))
        spread = durable(spread, "spread")

        def of(end: str, count: str, uses: DataFrame = uses, spread: DataFrame = spread) -> DataFrame:
            return uses.select(F.col("id").alias(end), "block", F.col("n").alias(count)).join(
                spread.select(F.col("id").alias(end), F.col("k").alias(f"{count}_k"), F.col("high").alias(f"{count}_high")), end)

        own = keyed.filter("src <> dst").join(of("src", "ns"), ["src", "block"]).join(of("dst", "nd"), ["dst", "block"]).filter("ns = 1 OR nd = 1")
        own = durable(own, "movable")
        fewer = F.col("ns_k") <= F.col("nd_k")
        sides = own.select("eid", "src", "dst", "block", "ns", "nd", F.when(fewer, F.col("src")).otherwise(F.col("dst")).alias("few"), F.when(fewer, F.col("dst")).otherwise(F.col("src")).alias("many"))
        there = sides.join(uses.select(F.col("id").alias("few"), F.col("block").alias("to")), "few").filter("to <> block")
        both = there.join(uses.select(F.col("id").alias("many"), F.col("block").alias("to")), ["many", "to"], "left_semi")
        known = both.select("eid", "src", "dst", "to", ((F.col("ns") == 1).cast("int") + (F.col("nd") == 1).cast("int")).alias("gain"))
        other = F.filter(F.concat("ns_high", "nd_high"), lambda b: b != F.col("block"))
        alone = own.filter("ns = 1 AND nd = 1").select("eid", "src", "dst", F.array_max(other).alias("to"), F.lit(1).alias("gain")).filter("`to` IS NOT NULL")
        best = known.unionByName(alone).groupBy("eid", "src", "dst").agg(F.max(F.struct("gain", "to")).alias("m"))
        # An edge moves if it is the best of both its ends.
        ranked_by = F.struct(F.col("m.gain").alias("g"), F.col("eid").alias("e"))
        claims = durable(best.select("eid", F.explode(F.array("src", "dst")).alias("id"), ranked_by.alias("r"), F.col("m.to").alias("to")), "claims")
        top = claims.groupBy("id").agg(F.max("r").alias("r"))
        won = claims.join(top, ["id", "r"]).groupBy("eid", "to").agg(F.count(F.lit(1)).alias("k"), F.max("r").alias("r")).filter("k = 2")
        if block_budget is not None:
            sizes = keyed.groupBy(F.col("block").alias("to")).agg(F.count(F.lit(1)).alias("size"))
            place = F.row_number().over(Window.partitionBy("to").orderBy(F.desc("r")))
            won = won.join(F.broadcast(sizes), "to").withColumn("place", place).filter(F.col("size") + F.col("place") <= block_budget)
        moved = durable(keyed.join(won.select("eid", "to"), "eid", "left").select("src", "dst", F.coalesce("to", "block").alias("block")), "moved")
        discard(keyed, uses, spread, own, claims)
        blocks = moved
    return blocks


def owners(blocks: DataFrame) -> DataFrame:
    """(id, own): the block with most of a vertex's edges, the smallest among equals."""
    uses = blocks.select("block", F.explode(F.array("src", "dst")).alias("id")).groupBy("id", "block").agg(F.count(F.lit(1)).alias("n"))
    return uses.groupBy("id").agg(F.max(F.struct("n", (-F.col("block")).alias("b"))).alias("m")).select("id", (-F.col("m.b")).cast("int").alias("own"))


def speculative_partition(edges: DataFrame, block_budget: int, merge_below: int | None = None, passes: int = 1, kind: str = "vertex", hub: int = 100) -> DataFrame:
    """Branches, merged where small, then adjusted: (src, dst, block).

    ``vertex`` cuts at vertices, and no block is over ``block_budget`` edges if
    ``merge_below`` is at most half of it (the default).  ``edge`` gives each vertex
    to the block with most of its edges and its out-edges with it; ``hybrid`` lets
    in-edges follow their destination, unless it has over ``hub`` of them.
    """
    merge_below = merge_below or max(1, block_budget // 2)
    cut = redistribute(merge_small(branch_decompose(edges, block_budget), merge_below), passes, block_budget)
    if kind == "vertex":
        return cut
    own = durable(owners(cut), "owners")
    a, b = own.select(F.col("id").alias("src"), F.col("own").alias("oa")), own.select(F.col("id").alias("dst"), F.col("own").alias("ob"))
    both = cut.select("src", "dst").join(a, "src").join(b, "dst")
    if kind == "edge":
        return both.select("src", "dst", F.col("oa").alias("block"))
    if kind == "hybrid":
        into = cut.groupBy("dst").agg(F.count(F.lit(1)).alias("into"))
        return both.join(into, "dst").select("src", "dst", F.when(F.col("into") <= hub, F.col("ob")).otherwise(F.col("oa")).alias("block"))
    raise ValueError("kind is vertex, edge or hybrid")


def estimate_memory(blocks: DataFrame, edge_bytes: int = 24, state_bytes: int = 32) -> DataFrame:
    """(block, edges, vertices, bytes): what a block and its state take in memory."""
    ends = blocks.select("block", F.explode(F.array("src", "dst")).alias("id")).distinct().groupBy("block").agg(F.count(F.lit(1)).alias("vertices"))
    sizes = blocks.groupBy("block").agg(F.count(F.lit(1)).alias("edges"))
    return sizes.join(ends, "block").select("block", "edges", "vertices", (F.col("edges") * edge_bytes + F.col("vertices") * state_bytes).alias("bytes"))


def assign_new_edges(blocks: DataFrame, delta: DataFrame) -> DataFrame:
    """Blocks for new edges of a growing graph: the block that knows both ends, else one of them,
    else a block by hash; the smallest number among equals."""
    known = blocks.select(F.explode(F.array("src", "dst")).alias("id"), "block").distinct()
    n = blocks.agg(F.max("block")).first()[0]
    fresh = delta.select("src", "dst").distinct()
    offers = fresh.select("src", "dst", F.explode(F.array("src", "dst")).alias("id")).join(known, "id").groupBy("src", "dst", "block").agg(F.count(F.lit(1)).alias("k"))
    best = offers.groupBy("src", "dst").agg(F.max(F.struct("k", (-F.col("block")).alias("b"))).alias("m"))
    return fresh.join(best, ["src", "dst"], "left").select(
        "src", "dst", F.coalesce((-F.col("m.b")).cast("int"), (hash_number(F.col("src").cast("string")) % ((n or 0) + 1)).cast("int")).alias("block")
    )
