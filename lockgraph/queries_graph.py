"""Registered graph queries: programs, variants, baselines, partitions, with their SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.plans import baselines, coloring, components, fixpoint, forest, partition, paths, patterns, rank, walk
from lockgraph.sources.graphs import GRAPH_SQL, GRAPHS, KINDS, edge_sample, symmetric, vertices

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLE_SQL[name] = sql


def graph(name: str) -> Query:
    return GRAPHS[name]


# ---- components

def wcc_sql(edges: str) -> str:
    return f"""WITH RECURSIVE g AS MATERIALIZED ({edges}),
      e AS MATERIALIZED (SELECT src, dst FROM g UNION SELECT dst, src FROM g),
      cc(v, l) USING KEY (v) AS (
        SELECT src, least(src, min(dst)) FROM e GROUP BY src
        UNION
        SELECT e.dst, min(c.l) FROM cc c JOIN e ON e.src = c.v JOIN recurring.cc r ON r.v = e.dst
        WHERE c.l < r.l GROUP BY e.dst)
      SELECT v AS id, l AS component FROM cc"""


for _g in ("order_part_r40", "order_part_r30", "doc_line", "page_link", "page_host", "event_chain", "turn_chain", "hierarchy"):
    register(f"q_wcc_{_g}", lambda s, d, g=_g: components.component_labels(GRAPHS[g](s, d)), wcc_sql(GRAPH_SQL[_g]))

for _g in ("order_part_r40", "doc_line", "page_link"):
    register(f"q_wcc_minlabel_{_g}", lambda s, d, g=_g: baselines.min_label_wcc(GRAPHS[g](s, d)), wcc_sql(GRAPH_SQL[_g]))

def _blocks(cut: str, edges: DataFrame, least: int = 8) -> DataFrame:
    """Blocks under the byte budget of a block, ``least`` of them at least."""
    count = edges.count()
    n = fixpoint.block_count(count, least=least)
    if cut == "grid":
        return partition.grid_cut(edges, n // 2, 2)
    if cut == "branch":
        return partition.speculative_partition(edges, max(2, count // n), passes=0)
    return {"edge": partition.edge_cut, "one_d": partition.one_d_cut, "degree": partition.degree_cut}[cut](edges, n)


def wcc_blocks(edges: DataFrame, cut: str, **flags) -> DataFrame:
    return fixpoint.run_blocks(fixpoint.Components(), _blocks(cut, edges), **flags)


for _c in ("edge", "grid", "one_d", "degree"):
    register(f"q_wcc_blocks_{_c}", lambda s, d, c=_c: wcc_blocks(GRAPHS["order_part_r30"](s, d), c), wcc_sql(GRAPH_SQL["order_part_r30"]))
register("q_wcc_blocks_branch", lambda s, d: wcc_blocks(GRAPHS["page_link"](s, d), "branch"), wcc_sql(GRAPH_SQL["page_link"]))
register("q_wcc_blocks_persist", lambda s, d: wcc_blocks(GRAPHS["page_link"](s, d), "edge", persist_updates=True), wcc_sql(GRAPH_SQL["page_link"]))
register("q_wcc_blocks_concurrent", lambda s, d: wcc_blocks(GRAPHS["page_link"](s, d), "edge", concurrent=2), wcc_sql(GRAPH_SQL["page_link"]))
register("q_wcc_blocks_grouped", lambda s, d: wcc_blocks(GRAPHS["page_link"](s, d), "edge", groups={b: b // 2 for b in range(8)}), wcc_sql(GRAPH_SQL["page_link"]))
register("q_wcc_blocks_prefetch", lambda s, d: wcc_blocks(GRAPHS["page_link"](s, d), "edge", prefetch=True, memory_budget=8192), wcc_sql(GRAPH_SQL["page_link"]))


def wcc_isolated(s: SparkSession, d: str) -> DataFrame:
    """Orders without lines are components of their own."""
    edges = GRAPHS["order_part_r40"](s, d)
    orders = s.read.parquet(f"{d}/orders.parquet").select((F.lit(KINDS["order"] << 40) + F.col("o_orderkey")).alias("id"))
    alone = patterns.isolated(orders, edges).select("id", F.col("id").alias("component"))
    return components.component_labels(edges).unionByName(alone)


register(
    "q_wcc_isolated", wcc_isolated,
    f"""SELECT * FROM ({wcc_sql(GRAPH_SQL['order_part_r40'])}) UNION ALL
        SELECT id, id FROM (SELECT {KINDS['order'] << 40} + o_orderkey AS id FROM orders
          WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 40))""",
)
register(
    "q_wcc_sizes",
    lambda s, d: components.component_labels(GRAPHS["doc_line"](s, d)).groupBy("component").agg(F.count(F.lit(1)).alias("size")),
    f"SELECT component, count(*) AS size FROM ({wcc_sql(GRAPH_SQL['doc_line'])}) GROUP BY component",
)
register(
    "q_wcc_count",
    lambda s, d: components.component_labels(GRAPHS["event_chain"](s, d)).agg(F.count_distinct("component").alias("components")),
    f"SELECT count(DISTINCT component) AS components FROM ({wcc_sql(GRAPH_SQL['event_chain'])})",
)
_HOOK_SQL = f"""WITH g AS MATERIALIZED ({GRAPH_SQL['page_link']}), e AS (SELECT src, dst FROM g UNION ALL SELECT dst, src FROM g)
    SELECT src AS id, least(src, min(dst)) AS parent FROM e GROUP BY src"""
register("q_lockstep_hook_once", lambda s, d: components.hook(GRAPHS["page_link"](s, d)), _HOOK_SQL)
register(
    "q_lockstep_jump_once", lambda s, d: components.jump(components.hook(GRAPHS["page_link"](s, d))),
    f"WITH h AS ({_HOOK_SQL}) SELECT a.id, coalesce(b.parent, a.parent) AS parent FROM h a LEFT JOIN h b ON a.parent = b.id",
)
register(
    "q_lockstep_contract_once", lambda s, d: components.contract(GRAPHS["page_link"](s, d), components.hook(GRAPHS["page_link"](s, d))),
    f"""WITH h AS MATERIALIZED ({_HOOK_SQL}), g AS ({GRAPH_SQL['page_link']})
    SELECT DISTINCT least(a.parent, b.parent) AS src, greatest(a.parent, b.parent) AS dst
    FROM g JOIN h a ON g.src = a.id JOIN h b ON g.dst = b.id WHERE a.parent <> b.parent""",
)

# ---- shortest paths
_TRADE_SYM = f"SELECT src, dst, weight FROM ({GRAPH_SQL['nation_trade']}) UNION ALL SELECT dst, src, weight FROM ({GRAPH_SQL['nation_trade']})"
_NATION0 = KINDS["nation"] << 40


def sssp_sql(edges: str, source: str) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED ({edges}), s AS ({source}),
      p(source, v, d) USING KEY (source, v) AS (
        SELECT id, id, 0::BIGINT FROM s
        UNION
        SELECT p.source, e.dst, min(p.d + e.weight)::BIGINT FROM p JOIN e ON e.src = p.v
          LEFT JOIN recurring.p r ON r.v = e.dst AND r.source = p.source
        WHERE r.d IS NULL OR p.d + e.weight < r.d GROUP BY p.source, e.dst)
      SELECT source, v AS id, d AS dist FROM p"""


def _trade(s: SparkSession, d: str) -> DataFrame:
    return symmetric(GRAPHS["nation_trade"](s, d))


def _one(s: SparkSession, i: int) -> DataFrame:
    return s.createDataFrame([(i,)], "id long")


def _user1(s: SparkSession, d: str) -> DataFrame:
    return GRAPHS["user_flow"](s, d).agg(F.min("src").alias("id"))


_USER1_SQL = "SELECT min(src) AS id FROM e"
_D = ["source", "id", "dist"]
register("q_sssp_nation", lambda s, d: paths.sssp(_trade(s, d), _one(s, _NATION0)).select(_D), sssp_sql(_TRADE_SYM, f"SELECT {_NATION0} AS id"))
register("q_sssp_bucketed", lambda s, d: paths.sssp(_trade(s, d), _one(s, _NATION0), bucket=50_000).select(_D), ORACLE_SQL["q_sssp_nation"])
register("q_sssp_user_flow", lambda s, d: paths.sssp(GRAPHS["user_flow"](s, d), _user1(s, d)).select(_D), sssp_sql(GRAPH_SQL["user_flow"], _USER1_SQL))


def _sssp_blocks(s: SparkSession, d: str, cut: str, one_hop: bool = False) -> DataFrame:
    edges = GRAPHS["user_flow"](s, d)
    source = edges.agg(F.min("src")).first()[0]
    return fixpoint.run_blocks(fixpoint.ShortestPaths(source, one_hop), _blocks(cut, edges, 4))


for _c in ("edge", "grid"):
    register(f"q_sssp_blocks_{_c}", lambda s, d, c=_c: _sssp_blocks(s, d, c), ORACLE_SQL["q_sssp_user_flow"])
register("q_sssp_hybrid", lambda s, d: _sssp_blocks(s, d, "edge", True), ORACLE_SQL["q_sssp_user_flow"])
def _ten(s: SparkSession, d: str) -> DataFrame:
    edges = GRAPHS["user_flow"](s, d)
    return paths.sssp(edges, paths.chosen_sources(vertices(edges), 10)).select(_D)


register(
    "q_sssp_10_sources", _ten,
    sssp_sql(GRAPH_SQL["user_flow"], "SELECT id FROM (SELECT src AS id FROM e UNION SELECT dst FROM e) ORDER BY md5('42|' || id), id LIMIT 10"),
)


def bfs_sql(edges: str, source: str) -> str:
    return f"SELECT id, dist FROM ({sssp_sql(f'SELECT src, dst, 1 AS weight FROM ({edges})', source)})"


register(
    "q_bfs_page_link",
    lambda s, d: paths.bfs(symmetric(GRAPHS["page_link"](s, d)), GRAPHS["page_link"](s, d).agg(F.min("src").alias("id"))),
    bfs_sql(f"SELECT src, dst FROM ({GRAPH_SQL['page_link']}) UNION SELECT dst, src FROM ({GRAPH_SQL['page_link']})", f"SELECT min(src) AS id FROM ({GRAPH_SQL['page_link']})"),
)
register(
    "q_bfs_turn_chain", lambda s, d: paths.bfs(GRAPHS["turn_chain"](s, d), GRAPHS["turn_chain"](s, d).agg(F.min("src").alias("id"))),
    bfs_sql(GRAPH_SQL["turn_chain"], "SELECT min(src) AS id FROM e"),
)


def _route(s: SparkSession, d: str) -> DataFrame:
    return paths.route(_trade(s, d), _NATION0, _NATION0 + 24)


register(
    "q_route_nation", _route,
    f"""WITH RECURSIVE e AS MATERIALIZED ({_TRADE_SYM}), p AS MATERIALIZED (SELECT id, dist FROM ({ORACLE_SQL['q_sssp_nation']})),
      before AS MATERIALIZED (SELECT b.id, min(a.id) AS pred FROM p b JOIN e ON e.dst = b.id JOIN p a ON a.id = e.src AND a.dist + e.weight = b.dist
        WHERE b.id <> {_NATION0} GROUP BY b.id),
      r(id, back) AS (SELECT {_NATION0 + 24}, 0 UNION ALL SELECT pred, back + 1 FROM r JOIN before USING (id))
      SELECT ((SELECT max(back) FROM r) - back)::INT AS step, id, dist FROM r JOIN p USING (id)""",
)
register(
    "q_apsp_nation", lambda s, d: paths.all_pairs(_trade(s, d)).select(F.col("src").alias("source"), F.col("dst").alias("id"), "dist"),
    sssp_sql(_TRADE_SYM, "SELECT DISTINCT src AS id FROM e"),
)

# ---- ranking


def pagerank_sql(edges: str) -> str:
    return f"""WITH RECURSIVE g AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({edges})),
      v AS MATERIALIZED (SELECT src AS id FROM g UNION SELECT dst FROM g),
      n AS MATERIALIZED (SELECT count(*) AS n FROM v),
      o AS MATERIALIZED (SELECT g.src, g.dst, deg FROM g JOIN (SELECT src, count(*) AS deg FROM g GROUP BY src) x USING (src)),
      pr(it, id, rank) AS (
        SELECT 0, id, 1000000000000 // n FROM v, n
        UNION ALL
        SELECT it + 1, v.id, (15 * 1000000000000 // 100 // n + 85 * coalesce(t, 0) // 100)::BIGINT
        FROM v CROSS JOIN n CROSS JOIN (SELECT DISTINCT it FROM pr) i
          LEFT JOIN (SELECT o.dst, sum(pr.rank // o.deg) AS t FROM pr JOIN o ON o.src = pr.id GROUP BY o.dst) m ON m.dst = v.id
        WHERE it < 10)
      SELECT id, rank::BIGINT AS rank FROM pr WHERE it = 10"""


for _g in ("user_flow", "page_link"):
    register(f"q_pagerank_{_g}", lambda s, d, g=_g: rank.pagerank(GRAPHS[g](s, d)), pagerank_sql(GRAPH_SQL[_g]))
register("q_pagerank_blocks", lambda s, d: rank.pagerank(partition.edge_cut(GRAPHS["user_flow"](s, d), 4), blocks="block"), pagerank_sql(GRAPH_SQL["user_flow"]))


def _rounded(df: DataFrame) -> DataFrame:
    return df.select("id", F.round(F.col("rank") * 1e6).cast("long").alias("rank_ppm"))


def pagerank_double_sql(edges: str, start: str = "1.0 / n", dangling: bool = False) -> str:
    lost = f" + coalesce((SELECT sum(rank) FROM pr WHERE id NOT IN (SELECT src FROM g)), 0) * ({start})" if dangling else ""
    return f"""WITH RECURSIVE g AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({edges})),
      v AS MATERIALIZED (SELECT src AS id FROM g UNION SELECT dst FROM g),
      n AS MATERIALIZED (SELECT count(*)::DOUBLE AS n FROM v),
      o AS MATERIALIZED (SELECT g.src, g.dst, deg FROM g JOIN (SELECT src, count(*) AS deg FROM g GROUP BY src) x USING (src)),
      pr(it, id, rank) AS (
        SELECT 0, id, ({start})::DOUBLE FROM v, n
        UNION ALL
        SELECT it + 1, v.id, 0.15::DOUBLE * ({start}) + 0.85::DOUBLE * (coalesce(t, 0){lost})
        FROM v CROSS JOIN n CROSS JOIN (SELECT DISTINCT it FROM pr) i
          LEFT JOIN (SELECT o.dst, sum(pr.rank / o.deg) AS t FROM pr JOIN o ON o.src = pr.id GROUP BY o.dst) m ON m.dst = v.id
        WHERE it < 10)
      SELECT id, round(rank * 1e6)::BIGINT AS rank_ppm FROM pr WHERE it = 10"""


register("q_pagerank_double", lambda s, d: _rounded(rank.pagerank_double(GRAPHS["user_flow"](s, d))), pagerank_double_sql(GRAPH_SQL["user_flow"]))
register("q_pagerank_dangling", lambda s, d: _rounded(rank.pagerank_double(GRAPHS["page_link"](s, d), dangling=True)), pagerank_double_sql(GRAPH_SQL["page_link"], dangling=True))
_FIRST_USER = (KINDS["user"] << 40) + 1
register(
    "q_pagerank_personal", lambda s, d: _rounded(rank.pagerank_double(GRAPHS["user_flow"](s, d), personal=_user1(s, d))),
    pagerank_double_sql(GRAPH_SQL["user_flow"], "CASE WHEN id = (SELECT min(src) FROM g) THEN 1.0 ELSE 0.0 END"),
)
_PUSHED = f"SELECT id, round(rank_ppm / 100.0)::BIGINT AS rank_myriad FROM ({pagerank_double_sql(GRAPH_SQL['page_link'])})"
register(
    "q_pagerank_push",
    lambda s, d: rank.pagerank_push(GRAPHS["page_link"](s, d), least=1e-9).select("id", F.round(F.round(F.col("rank") * 1e6).cast("long") / 100.0).cast("long").alias("rank_myriad")),
    _PUSHED,
)

# ---- colouring


def color_sql(edges: str) -> str:
    """Greedy in order of (degree, hash, id), worked off in layers: a vertex follows when all before it are coloured."""
    return f"""WITH RECURSIVE g AS MATERIALIZED ({edges}),
      e AS MATERIALIZED (SELECT src, dst FROM g WHERE src <> dst UNION SELECT dst, src FROM g WHERE src <> dst),
      o AS MATERIALIZED (SELECT src AS id, row_number() OVER (ORDER BY count(*) DESC, ('0x' || substr(md5(src::VARCHAR), 1, 8))::BIGINT, src) AS k FROM e GROUP BY src),
      w AS MATERIALIZED (SELECT e.src AS id, e.dst AS higher FROM e JOIN o a ON a.id = e.src JOIN o b ON b.id = e.dst WHERE b.k < a.k),
      need AS MATERIALIZED (SELECT id, count(*) AS n FROM w GROUP BY id),
      c(id, color) USING KEY (id) AS (
        SELECT id, 0::INT FROM o WHERE id NOT IN (SELECT id FROM w)
        UNION
        SELECT t.id, list_min(list_filter(range(0, len(t.taken) + 1), lambda x: NOT list_contains(t.taken, x::INT)))::INT
        FROM (SELECT w.id, list(DISTINCT r.color) AS taken, count(*) AS n FROM (SELECT DISTINCT w.id FROM c JOIN w ON w.higher = c.id) x
                JOIN w ON w.id = x.id JOIN recurring.c r ON r.id = w.higher GROUP BY w.id) t JOIN need ON need.id = t.id AND need.n = t.n)
      SELECT id, color FROM c"""


for _g in ("user_flow", "page_link", "order_part_r40"):
    register(f"q_color_{_g}", lambda s, d, g=_g: coloring.color(GRAPHS[g](s, d)), color_sql(GRAPH_SQL[_g]))


def _conflicts(s: SparkSession, d: str) -> DataFrame:
    """Of speculative colours: vertices, edges, edges with equal ends, vertices whose colour is over their degree."""
    both = durable(symmetric(GRAPHS["user_flow"](s, d).select("src", "dst")), "both_ways")
    c = durable(coloring.color_speculative(both), "guessed")
    own = both.join(c.select(F.col("id").alias("src"), F.col("color").alias("a")), "src").join(c.select(F.col("id").alias("dst"), F.col("color").alias("b")), "dst")
    per = own.groupBy("src").agg(F.count(F.lit(1)).alias("deg"), F.count_if(F.col("a") == F.col("b")).alias("same"), F.first("a").alias("a"))
    return per.agg(
        F.count(F.lit(1)).alias("vertices"), F.sum("deg").alias("ends"), F.sum("same").alias("conflicts"), F.count_if(F.col("a") > F.col("deg")).alias("over")
    )


_BOTH = "(SELECT src, dst FROM ({0}) WHERE src <> dst UNION SELECT dst, src FROM ({0}) WHERE src <> dst)"
register(
    "q_color_conflicts", _conflicts,
    f"SELECT count(DISTINCT src) AS vertices, count(*) AS ends, 0::BIGINT AS conflicts, 0::BIGINT AS over FROM {_BOTH.format(GRAPH_SQL['user_flow'])}",
)


def _bound(s: SparkSession, d: str) -> DataFrame:
    """The highest degree, and whether no speculative colour is over it."""
    edges = GRAPHS["page_link"](s, d)
    most = patterns.degrees(symmetric(edges.select("src", "dst"))).agg(F.max("deg").alias("most"))
    # two one-row tables
    return coloring.color_speculative(edges).agg(F.max("color").alias("c")).crossJoin(most).select("most", (F.col("c") <= F.col("most")).alias("within"))


register("q_color_bound", _bound, f"SELECT max(n) AS most, true AS within FROM (SELECT count(*) AS n FROM {_BOTH.format(GRAPH_SQL['page_link'])} GROUP BY src)")

# ---- forests


def msf_sql(edges: str) -> str:
    """Edges in order of (weight, ends), each kept if its ends are still apart: a list of every vertex's tree is carried along."""
    return f"""WITH RECURSIVE g AS MATERIALIZED (SELECT least(src, dst) AS src, greatest(src, dst) AS dst, min(weight) AS weight FROM ({edges}) WHERE src <> dst GROUP BY 1, 2),
      v AS MATERIALIZED (SELECT id, row_number() OVER (ORDER BY id)::INT AS i FROM (SELECT src AS id FROM g UNION SELECT dst FROM g)),
      r AS MATERIALIZED (SELECT g.*, a.i AS a, b.i AS b, row_number() OVER (ORDER BY weight, src, dst) AS k FROM g JOIN v a ON a.id = src JOIN v b ON b.id = dst),
      t(k, tree, kept) AS (
        SELECT 0::BIGINT, list(i ORDER BY i), false FROM v
        UNION ALL
        SELECT r.k, CASE WHEN t.tree[r.a] = t.tree[r.b] THEN t.tree ELSE list_transform(t.tree, lambda x: CASE WHEN x = t.tree[r.b] THEN t.tree[r.a] ELSE x END) END,
          t.tree[r.a] <> t.tree[r.b]
        FROM t JOIN r ON r.k = t.k + 1)
      SELECT r.src, r.dst, r.weight FROM t JOIN r USING (k) WHERE t.kept"""


register("q_msf_nation", lambda s, d: forest.msf(GRAPHS["nation_trade"](s, d)), msf_sql(GRAPH_SQL["nation_trade"]))
register("q_msf_blocks", lambda s, d: fixpoint.forest_by_blocks(partition.edge_cut(GRAPHS["nation_trade"](s, d), 4)), msf_sql(GRAPH_SQL["nation_trade"]))
register(
    "q_msf_weight", lambda s, d: forest.msf(GRAPHS["nation_trade"](s, d)).agg(F.count(F.lit(1)).alias("edges"), F.sum("weight").alias("weight")),
    f"SELECT count(*) AS edges, sum(weight)::BIGINT AS weight FROM ({msf_sql(GRAPH_SQL['nation_trade'])})",
)
register("q_msf_user_flow", lambda s, d: forest.msf(GRAPHS["user_flow"](s, d)), msf_sql(GRAPH_SQL["user_flow"]))

# ---- walks


def walk_sql(edges: str, steps: int = 5) -> str:
    parts = [f"""g AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({edges})), a AS MATERIALIZED (SELECT src, list_sort(list(dst)) AS o FROM g GROUP BY src),
      w0 AS MATERIALIZED (SELECT id AS walker, id AS pos FROM (SELECT src AS id FROM g UNION SELECT dst FROM g))"""]
    for i in range(1, steps + 1):
        parts.append(f"""w{i} AS MATERIALIZED (SELECT walker, CASE WHEN o IS NULL THEN pos
            ELSE o[(('0x' || substr(md5('42|' || walker || '|{i}'), 1, 8))::BIGINT % len(o) + 1)::INT] END AS pos FROM w{i - 1} LEFT JOIN a ON a.src = pos)""")
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(f"SELECT walker, {i} AS step, pos FROM w{i}" for i in range(steps + 1))


for _g in ("user_flow", "page_link"):
    register(f"q_walk_{_g}", lambda s, d, g=_g: walk.random_walk(GRAPHS[g](s, d)), walk_sql(GRAPH_SQL[_g]))
register(
    "q_walk_visits", lambda s, d: walk.random_walk(GRAPHS["user_flow"](s, d)).groupBy("pos").agg(F.count(F.lit(1)).alias("visits")),
    f"SELECT pos, count(*) AS visits FROM ({walk_sql(GRAPH_SQL['user_flow'])}) GROUP BY pos",
)


def weighted_walk_sql(edges: str, steps: int = 5) -> str:
    parts = [f"""g AS MATERIALIZED (SELECT src, dst, sum(weight) AS weight FROM ({edges}) GROUP BY src, dst),
      c AS MATERIALIZED (SELECT src, dst, sum(weight) OVER (PARTITION BY src ORDER BY dst) - weight AS lo, sum(weight) OVER (PARTITION BY src ORDER BY dst) AS hi, sum(weight) OVER (PARTITION BY src) AS total FROM g),
      t AS MATERIALIZED (SELECT DISTINCT src, total FROM c),
      w0 AS MATERIALIZED (SELECT id AS walker, id AS pos FROM (SELECT src AS id FROM g UNION SELECT dst FROM g))"""]
    for i in range(1, steps + 1):
        parts.append(f"""d{i} AS MATERIALIZED (SELECT walker, pos, ('0x' || substr(md5('42|' || walker || '|{i}'), 1, 8))::BIGINT % total AS x FROM w{i - 1} LEFT JOIN t ON t.src = pos),
          w{i} AS MATERIALIZED (SELECT walker, coalesce(c.dst, pos) AS pos FROM d{i} LEFT JOIN c ON c.src = pos AND x >= lo AND x < hi)""")
    return "WITH " + ", ".join(parts) + " " + " UNION ALL ".join(f"SELECT walker, {i} AS step, pos FROM w{i}" for i in range(steps + 1))


register("q_walk_weighted", lambda s, d: walk.weighted_walk(GRAPHS["user_flow"](s, d)), weighted_walk_sql(GRAPH_SQL["user_flow"]))
_COMPOSE = "a.o[(('0x' || substr(md5('42|' || id || '|1'), 1, 8))::BIGINT % len(a.o) + 1)::INT]"
register(
    "q_walk_compose", lambda s, d: walk.compose_walk(GRAPHS["user_flow"](s, d), 2),
    f"""WITH g AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({GRAPH_SQL['user_flow']})), a AS MATERIALIZED (SELECT src, list_sort(list(dst)) AS o FROM g GROUP BY src),
      m AS MATERIALIZED (SELECT id, CASE WHEN a.o IS NULL THEN id ELSE {_COMPOSE} END AS pos FROM (SELECT src AS id FROM g UNION SELECT dst FROM g) LEFT JOIN a ON a.src = id)
      SELECT m1.id, m4.pos FROM m m1 JOIN m m2 ON m2.id = m1.pos JOIN m m3 ON m3.id = m2.pos JOIN m m4 ON m4.id = m3.pos""",
)

# ---- counting
for _k in (3, 4, 5):
    register(
        f"q_star_{_k}", lambda s, d, k=_k: patterns.count_stars(GRAPHS["order_part"](s, d), k),
        f"SELECT {_k} AS k, count(*) AS stars FROM (SELECT src FROM ({GRAPH_SQL['order_part']}) GROUP BY src HAVING count(DISTINCT dst) >= {_k})",
    )
    _joins = " ".join(f"JOIN g g{i} ON g{i}.src = g{i - 1}.dst" for i in range(1, 3))
    _hops = ", ".join(
        [f"h1 AS (SELECT dst AS v, count(*)::HUGEINT AS n FROM g GROUP BY dst)"]
        + [f"h{i} AS (SELECT g.dst AS v, sum(h.n)::HUGEINT AS n FROM h{i - 1} h JOIN g ON g.src = h.v GROUP BY g.dst)" for i in range(2, _k + 1)]
    )
    register(
        f"q_path_{_k}", lambda s, d, k=_k: patterns.count_paths(GRAPHS["user_flow_purchase"](s, d), k),
        f"WITH g AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({GRAPH_SQL['user_flow_purchase']})), {_hops} SELECT {_k} AS k, sum(n)::BIGINT AS paths FROM h{_k}",
    )
register(
    "q_star_embeddings", lambda s, d: patterns.count_star_embeddings(GRAPHS["order_part"](s, d), 3),
    f"SELECT 3 AS k, sum(n * (n - 1) * (n - 2) // 6)::BIGINT AS embeddings FROM (SELECT count(DISTINCT dst) AS n FROM ({GRAPH_SQL['order_part']}) GROUP BY src)",
)
register(
    "q_simple_path_3", lambda s, d: patterns.count_simple_paths(GRAPHS["user_flow_purchase"](s, d), 3),
    f"""WITH g AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({GRAPH_SQL['user_flow_purchase']}))
      SELECT 3 AS k, count(*) AS paths FROM g a JOIN g b ON a.dst = b.src JOIN g c ON b.dst = c.src
      WHERE a.src <> b.dst AND a.src <> c.dst AND a.dst <> c.dst""",
)
_SYM = "(SELECT src, dst FROM ({0}) WHERE src <> dst UNION SELECT dst, src FROM ({0}) WHERE src <> dst)"
register(
    "q_wedge_count", lambda s, d: patterns.count_wedges(GRAPHS["page_link"](s, d)),
    f"SELECT sum(n * (n - 1) // 2)::BIGINT AS wedges FROM (SELECT count(*) AS n FROM {_SYM.format(GRAPH_SQL['page_link'])} GROUP BY src)",
)
register(
    "q_triangle_count", lambda s, d: patterns.triangles(GRAPHS["user_flow"](s, d)).agg(F.count(F.lit(1)).alias("triangles")),
    f"""WITH e AS MATERIALIZED {_SYM.format(GRAPH_SQL['user_flow'])} SELECT count(*) AS triangles
      FROM e a JOIN e b ON a.dst = b.src AND a.src < a.dst AND b.src < b.dst JOIN e c ON c.src = a.src AND c.dst = b.dst""",
)
_LABELS = f"SELECT id, CASE WHEN id % 2 = 0 THEN 'even' ELSE 'odd' END AS label FROM (SELECT src AS id FROM g UNION SELECT dst FROM g)"


def _simulation(s: SparkSession, d: str) -> DataFrame:
    edges = GRAPHS["user_flow_purchase"](s, d)
    labels = vertices(edges).select("id", F.when(F.col("id") % 2 == 0, "even").otherwise("odd").alias("label"))
    return patterns.simulate(edges, labels, {"a": "even", "b": "odd"}, [("a", "b"), ("b", "a")])


_sim = "\n".join(
    f""", a{i} AS MATERIALIZED (SELECT id FROM a{i - 1} WHERE id IN (SELECT src FROM g WHERE dst IN (SELECT id FROM b{i - 1}))),
       b{i} AS MATERIALIZED (SELECT id FROM b{i - 1} WHERE id IN (SELECT src FROM g WHERE dst IN (SELECT id FROM a{i - 1})))"""
    for i in range(1, 13)
)
register(
    "q_simulation", _simulation,
    f"""WITH g AS MATERIALIZED ({GRAPH_SQL['user_flow_purchase']}), l AS MATERIALIZED ({_LABELS}),
      a0 AS (SELECT id FROM l WHERE label = 'even'), b0 AS (SELECT id FROM l WHERE label = 'odd'){_sim}
      SELECT 'a' AS node, id FROM a12 UNION ALL SELECT 'b', id FROM b12""",
)
register(
    "q_common_neighbours",
    lambda s, d: patterns.neighbour_overlap(GRAPHS["user_flow_purchase"](s, d)).select("src", "dst", "common", F.round(F.col("jaccard") * 1e6).cast("long").alias("jaccard_ppm")),
    f"""WITH e AS MATERIALIZED {_SYM.format(GRAPH_SQL['user_flow_purchase'])}, n AS (SELECT src, count(*) AS deg FROM e GROUP BY src),
      c AS (SELECT e.src, e.dst, count(b.dst) AS common FROM e LEFT JOIN e a ON a.src = e.src LEFT JOIN e b ON b.src = e.dst AND b.dst = a.dst
        WHERE e.src < e.dst GROUP BY e.src, e.dst)
      SELECT c.src, c.dst, common, round(common * 1e6 / (x.deg + y.deg - common))::BIGINT AS jaccard_ppm FROM c JOIN n x ON x.src = c.src JOIN n y ON y.src = c.dst""",
)

# ---- cuts
_H = "('0x' || substr(md5({0}::VARCHAR), 1, 8))::BIGINT"
_CUT_SQL = {
    "edge": f"SELECT src, dst, ({_H.format('src')} % 8)::INT AS block FROM",
    "one_d": f"SELECT src, dst, ({_H.format('dst')} % 8)::INT AS block FROM",
    "grid": f"SELECT src, dst, ({_H.format('src')} % 4 * 2 + {_H.format('dst')} % 2)::INT AS block FROM",
}
for _c, _sql in _CUT_SQL.items():
    _cut = f"{_sql} ({GRAPH_SQL['doc_line']})"
    register(f"q_cut_{_c}", lambda s, d, c=_c: _blocks(c, GRAPHS["doc_line"](s, d)), _cut)
    register(
        f"q_partition_quality_{_c}", lambda s, d, c=_c: partition.partition_quality(_blocks(c, GRAPHS["doc_line"](s, d))),
        f"""WITH b AS MATERIALIZED ({_cut}), z AS (SELECT block, count(*) AS n FROM b GROUP BY block),
          c AS (SELECT id, count(DISTINCT block) AS k FROM (SELECT block, src AS id FROM b UNION ALL SELECT block, dst FROM b) GROUP BY id),
          x AS (SELECT count(*) AS blocks, sum(n)::BIGINT AS edges, max(n) AS most FROM z),
          y AS (SELECT count(*) AS vertices, sum(k)::BIGINT AS copies, count(*) FILTER (k > 1) AS border FROM c)
          SELECT blocks, edges, vertices, copies, border, copies * 1000000 // vertices AS replication_ppm, most * blocks * 1000000 // edges AS balance_ppm FROM x, y""",
    )
_EDGE_CUT = f"{_CUT_SQL['edge']} ({GRAPH_SQL['doc_line']})"
register(
    "q_block_graph", lambda s, d: partition.block_graph(_blocks("edge", GRAPHS["doc_line"](s, d))),
    f"""WITH b AS MATERIALIZED ({_EDGE_CUT}), u AS MATERIALIZED (SELECT DISTINCT id, block FROM (SELECT src AS id, block FROM b UNION ALL SELECT dst, block FROM b))
      SELECT x.block AS block_a, y.block AS block_b, count(*) AS shared FROM u x JOIN u y ON x.id = y.id AND x.block < y.block GROUP BY ALL""",
)


def _cover(s: SparkSession, d: str) -> DataFrame:
    """Of the whole partitioner: edges, edges lost, doubled, and blocks over the budget."""
    edges = durable(GRAPHS["page_link"](s, d), "edges")
    budget = max(2, edges.count() // 8)
    blocks = durable(partition.speculative_partition(edges, budget), "cut")
    back = edges.join(blocks.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")), ["src", "dst"], "left")
    over = blocks.groupBy("block").count().agg(F.count_if(F.col("count") > budget).alias("over_budget"))
    # two one-row tables
    return back.agg(F.count(F.lit(1)).alias("edges"), F.count_if(F.col("n").isNull()).alias("lost"), F.count_if(F.col("n") > 1).alias("doubled")).crossJoin(over)


register("q_blocks_cover_edges", _cover, f"SELECT count(*) AS edges, 0::BIGINT AS lost, 0::BIGINT AS doubled, 0::BIGINT AS over_budget FROM ({GRAPH_SQL['page_link']})")


def _gain(s: SparkSession, d: str) -> DataFrame:
    """Copies of vertices before edges are moved, the edges after, and whether copies have not risen."""
    before = durable(_blocks("edge", GRAPHS["page_link"](s, d)), "before")
    after = durable(partition.redistribute(before, 2), "after")
    copies = lambda b, n: b.select("block", F.explode(F.array("src", "dst")).alias("id")).distinct().agg(F.count(F.lit(1)).alias(n))
    # one-row tables
    counted = copies(after, "c").crossJoin(copies(before, "was")).crossJoin(after.select("src", "dst").distinct().agg(F.count(F.lit(1)).alias("edges")))
    return counted.select("was", "edges", (F.col("c") <= F.col("was")).alias("not_more"))


register(
    "q_redistribute_gain", _gain,
    f"""WITH b AS MATERIALIZED ({_CUT_SQL['edge']} ({GRAPH_SQL['page_link']}))
      SELECT (SELECT count(*) FROM (SELECT block, src FROM b UNION SELECT block, dst FROM b)) AS was, (SELECT count(*) FROM b) AS edges, true AS not_more""",
)


def branches_sql(edges: str) -> str:
    return f"""WITH RECURSIVE g AS MATERIALIZED ({edges}), e AS MATERIALIZED (SELECT src, dst FROM g WHERE src <> dst UNION SELECT dst, src FROM g WHERE src <> dst),
      top AS MATERIALIZED (SELECT src AS root FROM e GROUP BY src ORDER BY count(*) DESC, ('0x' || substr(md5(src::VARCHAR), 1, 8))::BIGINT, src LIMIT 1),
      s(id, level, branch) USING KEY (id) AS (
        SELECT dst, 1, dst FROM e JOIN top ON src = root
        UNION
        SELECT e.dst, min(s.level) + 1, min(s.branch) FROM s JOIN e ON e.src = s.id
        WHERE e.dst <> (SELECT root FROM top) AND e.dst NOT IN (SELECT id FROM recurring.s) GROUP BY e.dst)
      SELECT id, level, branch FROM s"""


register("q_bfs_branches", lambda s, d: partition.bfs_branches(GRAPHS["page_link"](s, d)), branches_sql(GRAPH_SQL["page_link"]))
for _p in (40, 70):
    register(
        f"q_edge_sample_{_p}", lambda s, d, p=_p: edge_sample(GRAPHS["doc_line"](s, d), p / 100),
        f"SELECT src, dst FROM ({GRAPH_SQL['doc_line']}) WHERE {_H.format(chr(40) + 'src || chr(124) || dst' + chr(41))} % 1000 < {_p * 10}",
    )
