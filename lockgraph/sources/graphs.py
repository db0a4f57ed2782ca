"""Graphs over the relational, event, text and page tables.

A builder gives distinct directed edges (src, dst[, weight]) of LONG ids.  Ids
of table rows carry their kind above bit 40; ids of text tokens are the first
60 bits of their MD5, the same number in any SQL engine.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lockgraph.functions.ranking import ranked

KINDS = {
    "customer": 1, "order": 2, "part": 3, "supplier": 4, "nation": 5, "region": 6,
    "user": 7, "event": 8, "page": 9, "doc": 10, "vec": 11, "turn": 12,
}


def read(spark: SparkSession, sf_dir: str, name: str, *columns: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet").select(*columns)


def encoded(kind: str, key: Column | str) -> Column:
    return F.lit(KINDS[kind] << 40) + (F.col(key) if isinstance(key, str) else key).cast("long")


def token_id(text: Column) -> Column:
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 15), 16, 10).cast("long")


def hash_number(text: Column) -> Column:
    """First 32 bits of the MD5 of a text."""
    return F.conv(F.substring(F.md5(text.cast("binary")), 1, 8), 16, 10).cast("long")


def order_part(spark: SparkSession, sf_dir: str, flag: str | None = None, least: int | None = None) -> DataFrame:
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey", "l_returnflag", "l_quantity")
    if flag is not None:
        lines = lines.filter(F.col("l_returnflag") == flag)
    if least is not None:
        lines = lines.filter(F.col("l_quantity") >= least)
    return lines.select(encoded("order", "l_orderkey").alias("src"), encoded("part", "l_partkey").alias("dst")).distinct()


def part_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    lines = read(spark, sf_dir, "lineitem", "l_partkey", "l_suppkey")
    return lines.select(encoded("part", "l_partkey").alias("src"), encoded("supplier", "l_suppkey").alias("dst")).distinct()


def part_copurchase(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pairs of parts of one order; lines are dealt out by order once, for the distinct parts and for the join."""
    parts = read(spark, sf_dir, "lineitem", "l_orderkey", "l_partkey").repartition("l_orderkey").distinct()
    other = parts.select("l_orderkey", F.col("l_partkey").alias("q"))
    return (
        parts.join(other, "l_orderkey").filter("l_partkey < q")
        .select(encoded("part", "l_partkey").alias("src"), encoded("part", "q").alias("dst")).distinct()
    )


def user_flow(spark: SparkSession, sf_dir: str, event_type: str | None = None) -> DataFrame:
    """User to the user of the next event; weight = how often."""
    events = read(spark, sf_dir, "events", "event_id", "ts", "user_id", "event_type")
    if event_type is not None:
        events = events.filter(F.col("event_type") == event_type)
    placed, _ = ranked(events.select("ts", "event_id", "user_id"), "ts", "event_id")
    after = placed.select((F.col("pos") - 1).alias("pos"), F.col("user_id").alias("next_id"))
    return (
        placed.join(after, "pos").filter("user_id <> next_id")
        .groupBy(encoded("user", "user_id").alias("src"), encoded("user", "next_id").alias("dst"))
        .agg(F.count(F.lit(1)).alias("weight"))
    )


def event_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    events = read(spark, sf_dir, "events", "event_id", "ts", "user_id")
    after = F.lead("event_id").over(Window.partitionBy("user_id").orderBy("ts", "event_id"))
    return events.select(encoded("event", "event_id").alias("src"), encoded("event", after).alias("dst")).filter("dst IS NOT NULL")


def page_link(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read(spark, sf_dir, "pages", "page_id", "html")
    hrefs = pages.select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("href"))
    return hrefs.select(encoded("page", "page_id").alias("src"), token_id(F.col("href")).alias("dst")).distinct()


def page_host(spark: SparkSession, sf_dir: str) -> DataFrame:
    pages = read(spark, sf_dir, "pages", "page_id", "url")
    host = F.regexp_extract("url", "^[a-z]+://([^/?#]*)", 1)
    return pages.select(encoded("page", "page_id").alias("src"), token_id(host).alias("dst")).distinct()


def doc_line(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Document to each of its lines; lines under 20 characters say little and are no vertices of this graph."""
    docs = read(spark, sf_dir, "documents", "doc_id", "text")
    lines = docs.select("doc_id", F.explode(F.split("text", "\n")).alias("line")).filter(F.length("line") >= 20)
    return lines.select(encoded("doc", "doc_id").alias("src"), token_id(F.col("line")).alias("dst")).distinct()


def turn_chain(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Turn to the next turn of the conversation; a turn's id is a hash of both numbers, so long conversations do not clash."""
    turns = read(spark, sf_dir, "conversations", "conv_id", "turn")
    after = F.lead("turn").over(Window.partitionBy("conv_id").orderBy("turn"))
    own, nxt = (token_id(F.concat_ws("|", F.col("conv_id").cast("string"), t.cast("string"))) for t in (F.col("turn"), F.col("after")))
    return turns.withColumn("after", after).filter("after IS NOT NULL").select(own.alias("src"), nxt.alias("dst"))


def nation_trade(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Nations of buyer and seller, once per pair; weight = lowest price in cents."""
    lines = read(spark, sf_dir, "lineitem", "l_orderkey", "l_suppkey", "l_extendedprice")
    orders = read(spark, sf_dir, "orders", "o_orderkey", "o_custkey")
    buyers = read(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    sellers = read(spark, sf_dir, "supplier", "s_suppkey", "s_nationkey")
    cents = F.round(F.col("l_extendedprice") * 100).cast("long")
    trades = (
        lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
        .join(buyers, F.col("o_custkey") == F.col("c_custkey"))
        .join(sellers, F.col("l_suppkey") == F.col("s_suppkey"))
        .filter("c_nationkey <> s_nationkey")
    )
    low, high = F.least("c_nationkey", "s_nationkey"), F.greatest("c_nationkey", "s_nationkey")
    return trades.groupBy(encoded("nation", low).alias("src"), encoded("nation", high).alias("dst")).agg(F.min(cents).alias("weight"))


#: Rows of vectors that are compared at a time.
VECTOR_CHUNK = 2048


def vector_knn(spark: SparkSession, sf_dir: str, k: int = 5) -> DataFrame:
    """Vector to its ``k`` nearest by cosine, ties by id; weight = distance in millionths.

    Vectors are dealt to chunks of bounded size; each pair of chunks is compared
    as two matrices in one task, which keeps the best ``k`` of every row.
    """
    import pandas as pd

    vectors = read(spark, sf_dir, "embeddings", "vec_id", F.col("embedding").cast("array<double>").alias("v"))
    chunks = max(1, -(-vectors.count() // VECTOR_CHUNK))
    own = vectors.withColumn("a", F.pmod(F.xxhash64("vec_id"), F.lit(chunks)))
    every = F.explode(F.sequence(F.lit(0).cast("long"), F.lit(chunks - 1).cast("long")))
    left, right = own.withColumn("b", every), own.withColumnRenamed("a", "b").withColumn("a", every)

    def nearest(key: tuple, rows: pd.DataFrame, others: pd.DataFrame) -> pd.DataFrame:
        import numpy as np

        if rows.empty or others.empty:
            return pd.DataFrame({"src": [], "dst": [], "far": []}).astype({"src": "int64", "dst": "int64", "far": "float64"})
        others = others.sort_values("vec_id")
        a, b = np.stack(rows["v"].to_list()), np.stack(others["v"].to_list())
        a, b = (m / np.linalg.norm(m, axis=1, keepdims=True) for m in (a, b))
        far = np.round(1e6 * (1 - a @ b.T))
        ids, names = rows["vec_id"].to_numpy(), others["vec_id"].to_numpy()
        far[ids[:, None] == names[None, :]] = np.inf
        best = np.argsort(far, axis=1, kind="stable")[:, :k]  # others ascend, so ties go to the smaller id
        out = pd.DataFrame({"src": np.repeat(ids, best.shape[1]), "dst": names[best].reshape(-1), "far": np.take_along_axis(far, best, axis=1).reshape(-1)})
        return out[np.isfinite(out["far"])]

    found = left.groupBy("a", "b").cogroup(right.groupBy("a", "b")).applyInPandas(nearest, "src long, dst long, far double")
    place = F.row_number().over(Window.partitionBy("src").orderBy("far", "dst"))
    kept = found.withColumn("place", place).filter(F.col("place") <= k)
    return kept.select(encoded("vec", "src").alias("src"), encoded("vec", "dst").alias("dst"), F.col("far").cast("long").alias("weight"))


def hierarchy(spark: SparkSession, sf_dir: str) -> DataFrame:
    nations = read(spark, sf_dir, "nation", "n_nationkey", "n_regionkey")
    buyers = read(spark, sf_dir, "customer", "c_custkey", "c_nationkey")
    return nations.select(encoded("region", "n_regionkey").alias("src"), encoded("nation", "n_nationkey").alias("dst")).unionByName(
        buyers.select(encoded("nation", "c_nationkey").alias("src"), encoded("customer", "c_custkey").alias("dst"))
    )


GRAPHS: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "order_part": order_part,
    "order_part_r30": lambda s, d: order_part(s, d, "R", 30),
    "order_part_r40": lambda s, d: order_part(s, d, "R", 40),
    "part_supplier": part_supplier,
    "part_copurchase": part_copurchase,
    "user_flow": user_flow,
    "user_flow_purchase": lambda s, d: user_flow(s, d, "purchase"),
    "event_chain": event_chain,
    "page_link": page_link,
    "page_host": page_host,
    "doc_line": doc_line,
    "turn_chain": turn_chain,
    "nation_trade": nation_trade,
    "hierarchy": hierarchy,
    "vector_knn": vector_knn,
}

_K = {k: v << 40 for k, v in KINDS.items()}


def _flow_sql(where: str = "") -> str:
    return f"""SELECT {_K['user']} + user_id AS src, {_K['user']} + nxt AS dst, count(*) AS weight FROM (
        SELECT user_id, lead(user_id) OVER (ORDER BY ts, event_id) AS nxt FROM events {where})
      WHERE nxt IS NOT NULL AND nxt <> user_id GROUP BY ALL"""


def _md5_sql(text: str, digits: int) -> str:
    return f"('0x' || substr(md5({text}), 1, {digits}))::BIGINT"


#: The same graphs for the SQL side.
GRAPH_SQL: dict[str, str] = {
    "order_part": f"SELECT DISTINCT {_K['order']} + l_orderkey AS src, {_K['part']} + l_partkey AS dst FROM lineitem",
    "order_part_r30": f"SELECT DISTINCT {_K['order']} + l_orderkey AS src, {_K['part']} + l_partkey AS dst FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 30",
    "order_part_r40": f"SELECT DISTINCT {_K['order']} + l_orderkey AS src, {_K['part']} + l_partkey AS dst FROM lineitem WHERE l_returnflag = 'R' AND l_quantity >= 40",
    "part_supplier": f"SELECT DISTINCT {_K['part']} + l_partkey AS src, {_K['supplier']} + l_suppkey AS dst FROM lineitem",
    "part_copurchase": f"SELECT DISTINCT {_K['part']} + a.l_partkey AS src, {_K['part']} + b.l_partkey AS dst FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey AND a.l_partkey < b.l_partkey",
    "user_flow": _flow_sql(),
    "user_flow_purchase": _flow_sql("WHERE event_type = 'purchase'"),
    "event_chain": f"SELECT {_K['event']} + event_id AS src, {_K['event']} + nxt AS dst FROM (SELECT event_id, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS nxt FROM events) WHERE nxt IS NOT NULL",
    "page_link": f"SELECT DISTINCT {_K['page']} + page_id AS src, {_md5_sql('h', 15)} AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS h FROM pages)",
    "page_host": f"SELECT DISTINCT {_K['page']} + page_id AS src, {_md5_sql('h', 15)} AS dst FROM (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]*)', 1) AS h FROM pages)",
    "doc_line": f"SELECT DISTINCT {_K['doc']} + doc_id AS src, {_md5_sql('l', 15)} AS dst FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS l FROM documents) WHERE length(l) >= 20",
    "turn_chain": f"SELECT {_md5_sql("conv_id || '|' || turn", 15)} AS src, {_md5_sql("conv_id || '|' || nxt", 15)} AS dst FROM (SELECT conv_id, turn, lead(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS nxt FROM conversations) WHERE nxt IS NOT NULL",
    "nation_trade": f"""SELECT {_K['nation']} + least(c_nationkey, s_nationkey)::BIGINT AS src, {_K['nation']} + greatest(c_nationkey, s_nationkey)::BIGINT AS dst,
        min(round(l_extendedprice * 100)::BIGINT) AS weight
      FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey
      WHERE c_nationkey <> s_nationkey GROUP BY ALL""",
    "hierarchy": f"SELECT {_K['region']} + n_regionkey::BIGINT AS src, {_K['nation']} + n_nationkey::BIGINT AS dst FROM nation UNION ALL SELECT {_K['nation']} + c_nationkey::BIGINT, {_K['customer']} + c_custkey FROM customer",
    "vector_knn": f"""SELECT {_K['vec']} + src AS src, {_K['vec']} + dst AS dst, far::BIGINT AS weight FROM (
        SELECT a.vec_id AS src, b.vec_id AS dst, round(1e6 * (1 - list_cosine_similarity(a.embedding::DOUBLE[], b.embedding::DOUBLE[]))) AS far
        FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) QUALIFY row_number() OVER (PARTITION BY src ORDER BY far, dst) <= 5""",
}


def symmetric(edges: DataFrame) -> DataFrame:
    """Both directions, self-loops gone, each pair once (the lowest weight stays)."""
    weighted = "weight" in edges.columns
    own = edges.filter("src <> dst")
    back = own.select(F.col("dst").alias("src"), F.col("src").alias("dst"), *(["weight"] if weighted else []))
    both = own.select("src", "dst", *(["weight"] if weighted else [])).unionByName(back)
    return both.groupBy("src", "dst").agg(F.min("weight").alias("weight")) if weighted else both.distinct()


def vertices(edges: DataFrame) -> DataFrame:
    return edges.select(F.explode(F.array("src", "dst")).alias("id")).distinct()


def edge_sample(edges: DataFrame, share: float) -> DataFrame:
    """A share of the edges by a hash of their ends: the same edges on every run."""
    key = F.concat_ws("|", F.col("src").cast("string"), F.col("dst").cast("string"))
    return edges.filter(hash_number(key) % 1000 < int(1000 * share))
