"""Registered queries across computation models, groupings and modes, and of what rounds read."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.plans import baselines, coloring, components, fixpoint, forest, lockstep, partition, paths, rank, walk
from lockgraph.queries_graph import (
    _NATION0, _TRADE_SYM, Query, _blocks, _ten, _trade, _user1, bfs_sql, color_sql, msf_sql, pagerank_sql, sssp_sql, walk_sql, wcc_sql,
)
from lockgraph.queries_graph import ORACLE_SQL as GRAPH_ORACLE
from lockgraph.sources.graphs import GRAPH_SQL, GRAPHS, symmetric, vertices

QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def register(name: str, query: Query, sql: str | None = None) -> None:
    QUERIES[name] = query
    if sql is not None:
        ORACLE_SQL[name] = sql


#: Short names of the models in keys.
MODELS = {"vc": "vertex", "ec": "grid", "od": "demand"}
_TRADE_DIST = f"SELECT id, dist FROM ({GRAPH_ORACLE['q_sssp_nation']})"

# ---- programs on the baseline models; the hybrid keeps blocks and goes one hop inside them
for _key, _model in MODELS.items():
    register(f"q_wcc_{_key}", lambda s, d, m=_model: baselines.min_label_wcc(GRAPHS["page_link"](s, d), m), wcc_sql(GRAPH_SQL["page_link"]))
    register(f"q_sssp_{_key}", lambda s, d, m=_model: baselines.sssp_by_messages(_trade(s, d), _NATION0, m), _TRADE_DIST)
    register(f"q_pagerank_{_key}", lambda s, d, m=_model: baselines.pagerank_by_messages(GRAPHS["user_flow"](s, d), m), pagerank_sql(GRAPH_SQL["user_flow"]))
    register(f"q_color_{_key}", lambda s, d, m=_model: baselines.color_by_messages(GRAPHS["page_link"](s, d), m), color_sql(GRAPH_SQL["page_link"]))
    register(f"q_msf_{_key}", lambda s, d, m=_model: baselines.msf_by_messages(GRAPHS["nation_trade"](s, d), m), msf_sql(GRAPH_SQL["nation_trade"]))
    register(f"q_walk_{_key}", lambda s, d, m=_model: baselines.walk_by_messages(GRAPHS["user_flow"](s, d), m), walk_sql(GRAPH_SQL["user_flow"]))
register("q_wcc_hyb", lambda s, d: fixpoint.run_blocks(fixpoint.Labels(), _blocks("edge", symmetric(GRAPHS["page_link"](s, d)), 4)), wcc_sql(GRAPH_SQL["page_link"]))
register("q_pagerank_hyb", lambda s, d: rank.pagerank(_blocks("edge", GRAPHS["user_flow"](s, d), 4), blocks="block"), pagerank_sql(GRAPH_SQL["user_flow"]))
register("q_color_hyb", lambda s, d: coloring.color_by_blocks(GRAPHS["page_link"](s, d), 4), color_sql(GRAPH_SQL["page_link"]))
register("q_msf_hyb", lambda s, d: fixpoint.forest_by_blocks(_blocks("edge", GRAPHS["nation_trade"](s, d), 4), contraction=False), msf_sql(GRAPH_SQL["nation_trade"]))
register("q_walk_hyb", lambda s, d: walk.walk_by_blocks(GRAPHS["user_flow"](s, d), 4, one_hop=True), walk_sql(GRAPH_SQL["user_flow"]))

# ---- colouring and walks in blocks
for _n in (1, 8):
    register(f"q_color_blocks_{_n}", lambda s, d, n=_n: coloring.color_by_blocks(GRAPHS["order_part_r40"](s, d), n), color_sql(GRAPH_SQL["order_part_r40"]))
    register(f"q_walk_blocks_{_n}", lambda s, d, n=_n: walk.walk_by_blocks(GRAPHS["page_link"](s, d), n), walk_sql(GRAPH_SQL["page_link"]))
register(
    "q_color_copurchase",
    lambda s, d: coloring.color_by_bands(e := durable(GRAPHS["part_copurchase"](s, d), "pairs"), fixpoint.block_count(e.count())),
    color_sql(GRAPH_SQL["part_copurchase"]),
)
register("q_walk_ends", lambda s, d: walk.end_distribution(walk.random_walk(GRAPHS["user_flow"](s, d))), f"SELECT pos, count(*) AS walkers FROM ({walk_sql(GRAPH_SQL['user_flow'])}) WHERE step = 5 GROUP BY pos")
register("q_msf_vector_knn", lambda s, d: forest.msf(GRAPHS["vector_knn"](s, d)), msf_sql(GRAPH_SQL["vector_knn"]))
register("q_vector_knn", lambda s, d: GRAPHS["vector_knn"](s, d), GRAPH_SQL["vector_knn"])

# ---- groupings of blocks under a budget
_GROUPING = {"shared": 3, "rand": 3, "static": 1}


def _grouped(program, edges: DataFrame, policy: str, metrics: fixpoint.RunMetrics | None = None) -> DataFrame:
    """Twelve blocks or more, a budget of three of them for a group."""
    edges = durable(edges, "edges")
    blocks = durable(_blocks("edge", edges, 12), "blocks")
    budget = 3 * max(1, edges.count() // 12) * fixpoint.EDGE_BYTES * 5 // 4
    return fixpoint.run_blocks(program, blocks, policy=policy, memory_budget=budget, metrics=metrics)


for _p in _GROUPING:
    register(f"q_wcc_group_{_p}", lambda s, d, p=_p: _grouped(fixpoint.Components(), GRAPHS["order_part_r40"](s, d), p), wcc_sql(GRAPH_SQL["order_part_r40"]))
    register(
        f"q_sssp_group_{_p}",
        lambda s, d, p=_p: _grouped(fixpoint.ShortestPaths(GRAPHS["user_flow"](s, d).agg(F.min("src")).first()[0]), GRAPHS["user_flow"](s, d), p),
        GRAPH_ORACLE["q_sssp_user_flow"],
    )

# ---- the programming model
register("q_wcc_model_memory", lambda s, d: lockstep.run(lockstep.ComponentsProgram(), GRAPHS["doc_line"](s, d), "memory"), wcc_sql(GRAPH_SQL["doc_line"]))
register("q_wcc_model_blocks", lambda s, d: lockstep.run(lockstep.ComponentsProgram(), GRAPHS["doc_line"](s, d), "blocks"), wcc_sql(GRAPH_SQL["doc_line"]))
register("q_wcc_model_auto", lambda s, d: lockstep.run(lockstep.ComponentsProgram(), GRAPHS["page_link"](s, d), memory_bytes=1 << 14), wcc_sql(GRAPH_SQL["page_link"]))
register("q_sssp_model", lambda s, d: lockstep.run(lockstep.DistancesProgram(_NATION0), _trade(s, d), "memory"), GRAPH_ORACLE["q_sssp_nation"])


def _rules(s: SparkSession, d: str) -> DataFrame:
    """Every edge writes its weight to its destination, under each rule."""
    graph = lockstep.Lockstep(GRAPHS["user_flow"](s, d))
    none = F.lit(None).cast("long")
    graph.declare(vertex={r: none for r in ("min", "max", "sum", "first")} | {"append": F.lit(None).cast("array<bigint>")}, edge={"heavy": F.lit(False)})
    for rule in ("min", "max", "sum", "first", "append"):
        graph.edge_lockstep(rule, target=F.col("dst"), value=F.col("weight"), rule=rule)
    graph.edge_status_lockstep({"heavy": F.col("weight") == F.col("dst_max")})
    heavy = graph.edges.filter("heavy").groupBy(F.col("dst").alias("id")).agg(F.count(F.lit(1)).alias("heavy"))
    out = graph.state.join(heavy, "id", "left")
    listed = F.array_join(F.transform("append", lambda x: x.cast("string")), ",")
    return out.select("id", F.col("min").alias("low"), F.col("max").alias("high"), F.col("sum").alias("total"), F.col("first").alias("early"), listed.alias("listed"), F.coalesce("heavy", F.lit(0)).alias("heavy"))


register(
    "q_lockstep_rules", _rules,
    f"""WITH g AS MATERIALIZED ({GRAPH_SQL['user_flow']}), v AS (SELECT src AS id FROM g UNION SELECT dst FROM g),
      a AS (SELECT dst AS id, min(weight) AS low, max(weight) AS high, sum(weight)::BIGINT AS total, arg_min(weight, src) AS early, array_to_string(list_sort(list(weight)), ',') AS listed FROM g GROUP BY dst),
      h AS (SELECT dst AS id, count(*) AS heavy FROM g JOIN a ON a.id = dst AND a.high = weight GROUP BY dst)
      SELECT v.id, low, high, total, early, listed, coalesce(heavy, 0) AS heavy FROM v LEFT JOIN a USING (id) LEFT JOIN h USING (id)""",
)


def _rewritten(s: SparkSession, d: str) -> DataFrame:
    """Edges moved to the smaller end of each end's smallest edge, loops gone, equal ones one."""
    graph = lockstep.Lockstep(GRAPHS["page_link"](s, d))
    graph.declare(vertex={"low": F.col("id")})
    graph.edge_lockstep("low", F.col("dst"), F.col("src"), "min", accept=F.least)
    graph.edge_lockstep("low", F.col("src"), F.col("dst"), "min", accept=F.least)
    graph.vertex_lockstep({"low": F.col("far")}, reads={"far": ("low", "low")})
    graph.rewrite_edges(F.least("src_low", "dst_low"), F.greatest("src_low", "dst_low"), keep=F.col("src_low") != F.col("dst_low"))
    return graph.edges


_LOW = "SELECT id, least(id, min(n)) AS low FROM (SELECT src AS id, dst AS n FROM g UNION ALL SELECT dst, src FROM g) GROUP BY id"
register(
    "q_lockstep_rewrite", _rewritten,
    f"""WITH g AS MATERIALIZED ({GRAPH_SQL['page_link']}), h AS MATERIALIZED ({_LOW}), j AS MATERIALIZED (SELECT a.id, b.low FROM h a JOIN h b ON b.id = a.low)
      SELECT DISTINCT least(a.low, b.low) AS src, greatest(a.low, b.low) AS dst FROM g JOIN j a ON a.id = g.src JOIN j b ON b.id = g.dst WHERE a.low <> b.low""",
)

# ---- what rounds read


def flood_sql(edges: str, start: str = "id", message: str = "x.value") -> str:
    """(round, changed, edges_read) of values that fall along edges, read on demand."""
    return f"""WITH RECURSIVE e AS MATERIALIZED ({edges}), v AS MATERIALIZED (SELECT src AS id FROM e UNION SELECT dst FROM e),
      deg AS MATERIALIZED (SELECT src, count(*) AS n FROM e GROUP BY src),
      f(t, id, value, changed) AS (
        SELECT 0, id, {start}, ({start}) IS NOT NULL FROM v
        UNION ALL
        SELECT f.t + 1, f.id, least(f.value, m.m), coalesce(m.m < coalesce(f.value, 9223372036854775807), false)
        FROM f LEFT JOIN (SELECT e.dst, min({message}) AS m FROM f x JOIN e ON e.src = x.id WHERE x.changed GROUP BY e.dst) m ON m.dst = f.id
        WHERE EXISTS (SELECT 1 FROM f WHERE changed)),
      r AS (SELECT t, count(*) FILTER (changed) AS changed, coalesce(sum(n) FILTER (changed), 0)::BIGINT AS out FROM f LEFT JOIN deg ON deg.src = f.id GROUP BY t)
      SELECT (a.t - 1)::INT AS round, a.changed, b.out AS edges_read FROM r a JOIN r b ON b.t = a.t - 1"""


_WCC_IO = flood_sql(f"SELECT src, dst FROM ({GRAPH_SQL['doc_line']}) UNION SELECT dst, src FROM ({GRAPH_SQL['doc_line']})")
_SSSP_IO = flood_sql(_TRADE_SYM, f"CASE WHEN id = {_NATION0} THEN 0::BIGINT END", "x.value + e.weight")


def _io(run) -> Query:
    def query(s: SparkSession, d: str) -> DataFrame:
        metrics = fixpoint.RunMetrics()
        run(s, d, metrics)
        return metrics.frame(s).select("round", "changed", "edges_read")

    return query


register("q_round_io_wcc", _io(lambda s, d, m: baselines.min_label_wcc(GRAPHS["doc_line"](s, d), "demand", m)), _WCC_IO)
register("q_round_io_sssp", _io(lambda s, d, m: baselines.sssp_by_messages(_trade(s, d), _NATION0, "demand", m)), _SSSP_IO)
register(
    "q_round_io_coloring", _io(lambda s, d, m: baselines.color_by_messages(GRAPHS["page_link"](s, d), "demand", m)),
    f"""WITH RECURSIVE g AS MATERIALIZED ({GRAPH_SQL['page_link']}),
      e AS MATERIALIZED (SELECT src, dst FROM g WHERE src <> dst UNION SELECT dst, src FROM g WHERE src <> dst),
      o AS MATERIALIZED (SELECT src AS id, row_number() OVER (ORDER BY count(*) DESC, ('0x' || substr(md5(src::VARCHAR), 1, 8))::BIGINT, src) AS k FROM e GROUP BY src),
      w AS MATERIALIZED (SELECT e.src AS id, e.dst AS higher FROM e JOIN o a ON a.id = e.src JOIN o b ON b.id = e.dst WHERE b.k < a.k),
      need AS MATERIALIZED (SELECT id, count(*) AS n FROM w GROUP BY id),
      c(id, layer) USING KEY (id) AS (
        SELECT id, 0 FROM o WHERE id NOT IN (SELECT id FROM w)
        UNION
        SELECT t.id, t.layer FROM (SELECT w.id, max(r.layer) + 1 AS layer, count(*) AS n FROM (SELECT DISTINCT w.id FROM c JOIN w ON w.higher = c.id) x
            JOIN w ON w.id = x.id JOIN recurring.c r ON r.id = w.higher GROUP BY w.id) t JOIN need ON need.id = t.id AND need.n = t.n),
      per AS (SELECT layer, count(*) AS n, coalesce(sum(k), 0)::BIGINT AS out FROM c LEFT JOIN (SELECT higher, count(*) AS k FROM w GROUP BY higher) x ON x.higher = c.id GROUP BY layer)
      SELECT a.layer::INT AS round, coalesce(b.n, 0) AS changed, a.out AS edges_read FROM per a LEFT JOIN per b ON b.layer = a.layer + 1""",
)


def _rounds_wcc(s: SparkSession, d: str) -> DataFrame:
    """Supersteps of flooding, and whether contraction and blocks take no more rounds."""
    trace, flood, blocks = components.Trace(), fixpoint.RunMetrics(), fixpoint.RunMetrics()
    edges = durable(GRAPHS["doc_line"](s, d), "edges")
    components.component_labels(edges, trace).count()
    baselines.min_label_wcc(edges, metrics=flood)
    fixpoint.run_blocks(fixpoint.Components(), _blocks("edge", edges), metrics=blocks)
    return s.createDataFrame([(len(flood.rounds), trace.rounds <= len(flood.rounds), len(blocks.rounds) <= len(flood.rounds))], "flooding long, contraction_fewer boolean, blocks_fewer boolean")


register("q_rounds_compare_wcc", _rounds_wcc, f"SELECT count(*) AS flooding, true AS contraction_fewer, true AS blocks_fewer FROM ({_WCC_IO})")


def _rounds_sssp(s: SparkSession, d: str) -> DataFrame:
    """Supersteps of messages, and whether blocks that relax inside take no more rounds."""
    hops, blocks = fixpoint.RunMetrics(), fixpoint.RunMetrics()
    edges = durable(_trade(s, d), "edges")
    baselines.sssp_by_messages(edges, _NATION0, metrics=hops)
    fixpoint.run_blocks(fixpoint.ShortestPaths(_NATION0), _blocks("edge", edges, 4), metrics=blocks)
    # Blocks have a seed and a last quiet exchange besides.
    return s.createDataFrame([(len(hops.rounds), len(blocks.rounds) - 2 <= len(hops.rounds))], "messages long, blocks_not_more boolean")


register("q_rounds_compare_sssp", _rounds_sssp, f"SELECT count(*) AS messages, true AS blocks_not_more FROM ({_SSSP_IO})")


def _ratios(s: SparkSession, d: str) -> DataFrame:
    """Edges read by full scans against edges read on demand, per program."""
    out = []
    for name, run in (("wcc", lambda m, x: baselines.min_label_wcc(GRAPHS["doc_line"](s, d), m, x)), ("sssp", lambda m, x: baselines.sssp_by_messages(_trade(s, d), _NATION0, m, x))):
        read = []
        for model in ("vertex", "demand"):
            metrics = fixpoint.RunMetrics()
            run(model, metrics)
            read.append(int(metrics.total("edges_read")))
        out.append((name, read[0], read[1], read[0] * 1000 // read[1]))
    return s.createDataFrame(out, "program string, scanned long, demanded long, ratio_permille long")


def _ratio_sql(name: str, io: str, edges: str) -> str:
    return f"SELECT '{name}' AS program, scanned, demanded, scanned * 1000 // demanded AS ratio_permille FROM (SELECT count(*) * (SELECT count(*) FROM ({edges})) AS scanned, sum(edges_read)::BIGINT AS demanded FROM ({io}))"


register(
    "q_ratio_table", _ratios,
    _ratio_sql("wcc", _WCC_IO, f"SELECT src, dst FROM ({GRAPH_SQL['doc_line']}) UNION SELECT dst, src FROM ({GRAPH_SQL['doc_line']})") + " UNION ALL " + _ratio_sql("sssp", _SSSP_IO, _TRADE_SYM),
)

# ---- searches, distances, samples
register("q_bfs_event_chain", lambda s, d: paths.bfs(GRAPHS["event_chain"](s, d), GRAPHS["event_chain"](s, d).agg(F.min("src").alias("id"))), bfs_sql(GRAPH_SQL["event_chain"], "SELECT min(src) AS id FROM e"))
_LINKS = f"SELECT src, dst FROM ({GRAPH_SQL['page_link']}) UNION SELECT dst, src FROM ({GRAPH_SQL['page_link']})"
_FROM_FIRST = bfs_sql(_LINKS, f"SELECT min(src) AS id FROM ({GRAPH_SQL['page_link']})")
register(
    "q_bfs_sample",
    lambda s, d: paths.bfs_sample(symmetric(GRAPHS["page_link"](s, d)), GRAPHS["page_link"](s, d).agg(F.min("src").alias("id")), 100),
    f"""WITH k AS MATERIALIZED (SELECT id FROM ({_FROM_FIRST}) ORDER BY dist, id LIMIT 100)
      SELECT src, dst FROM ({_LINKS}) WHERE src IN (SELECT id FROM k) AND dst IN (SELECT id FROM k)""",
)
register(
    "q_mean_distance", lambda s, d: paths.mean_distance(GRAPHS["user_flow"](s, d)),
    f"""SELECT count(*) AS pairs, sum(dist)::BIGINT AS hops, round(sum(dist) / count(*), 6) AS mean FROM ({sssp_sql(
        f"SELECT src, dst, 1 AS weight FROM ({GRAPH_SQL['user_flow']})", "SELECT id FROM (SELECT src AS id FROM e UNION SELECT dst FROM e) ORDER BY md5('42|' || id), id LIMIT 10")}) WHERE dist > 0""",
)

# ---- forms of the partitioner, memory of blocks


def _kinds(s: SparkSession, d: str) -> DataFrame:
    """Of each form: edges kept once, and vertices whose out-edges lie in several blocks (none, where out-edges stay together)."""
    edges = durable(GRAPHS["page_link"](s, d), "edges")
    budget = max(2, edges.count() // 8)
    out = []
    for kind in ("vertex", "edge", "hybrid"):
        blocks = durable(partition.speculative_partition(edges, budget, kind=kind), kind)
        spread = blocks.groupBy("src").agg(F.count_distinct("block").alias("k")).filter("k > 1").count()
        out.append((kind, blocks.select("src", "dst").distinct().count(), spread if kind == "edge" else -1))
    return s.createDataFrame(out, "kind string, edges long, split_sources long")


register(
    "q_partition_kinds", _kinds,
    f"SELECT kind, (SELECT count(*) FROM ({GRAPH_SQL['page_link']})) AS edges, CASE kind WHEN 'edge' THEN 0 ELSE -1 END::BIGINT AS split_sources FROM (VALUES ('vertex'), ('edge'), ('hybrid')) t(kind)",
)
_EDGE_CUT = f"SELECT src, dst, (('0x' || substr(md5(src::VARCHAR), 1, 8))::BIGINT % 8)::INT AS block FROM ({GRAPH_SQL['doc_line']})"
register(
    "q_block_memory", lambda s, d: partition.estimate_memory(_blocks("edge", GRAPHS["doc_line"](s, d))),
    f"""WITH b AS MATERIALIZED ({_EDGE_CUT}), v AS (SELECT block, count(*) AS vertices FROM (SELECT block, src AS id FROM b UNION SELECT block, dst FROM b) GROUP BY block),
      e AS (SELECT block, count(*) AS edges FROM b GROUP BY block) SELECT block, edges, vertices, edges * 24 + vertices * 32 AS bytes FROM e JOIN v USING (block)""",
)
