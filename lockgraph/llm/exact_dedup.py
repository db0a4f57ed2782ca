"""Exact dedup against a persistent digest index.

The index lies at a path that all nodes see and outlives the session.  It is
partitioned by batch, and within a batch bucketed and sorted by digest.  A batch
is reduced to one row per digest, anti-joined by sort-merge with what other
batches brought, and what is new is appended under the batch's own name; so a
later batch is checked against all earlier ones without reading their texts, and
one that is run again replaces its own rows.  Only DataFrame functions are used.

Defined cases: a null text is the empty text; of equal texts the smallest
doc_id stays (a null doc_id only if the group has no other); rows that repeat a
doc_id and a text are verdicts of their own, and ``keep_first`` leaves one of
them; an empty table gives no rows; other columns are passed over.
"""

from __future__ import annotations

import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable, scratch_path
from lockgraph.llm.common import text_or_empty

#: ASCII white space, as one run.
WHITE_RUN = r"[\x20\x09-\x0D]+"
#: Batches that a whole table is fed to an index in, by ascending doc_id.
BATCHES = 2


def text_digest(column: str = "text") -> Column:
    """SHA-256 (hex) of the text with each run of white space as one space."""
    return F.sha2(F.regexp_replace(text_or_empty(column), WHITE_RUN, " "), 256)


def digests(docs: DataFrame) -> DataFrame:
    """(doc_id, digest) of every row; narrow, the texts are read here and nowhere else."""
    return docs.select(F.col("doc_id").cast("long"), F.unhex(text_digest()).alias("digest"))


class DigestIndex:
    """Digests seen so far, with the id that stands for each.

    ``buckets`` is fixed when the index is made and found again in its path; the
    sort-merge joins then shuffle the batch alone, whatever the index has grown to.
    Two writers at once may both add a digest, under their own batches: readers
    take the smallest id.
    """

    def __init__(self, spark: SparkSession, path: str | None = None, buckets: int | None = None):
        self.spark = spark
        self.path = (path or scratch_path(spark, "digest_index")).rstrip("/")
        stored = self._stored_buckets()
        self.buckets = stored or buckets or int(spark.conf.get("spark.sql.shuffle.partitions"))
        self.name = f"digest_index_{uuid.uuid4().hex}"  # of this session's view of it
        spark.sql(
            f"CREATE TABLE {self.name} (digest BINARY, keep_id BIGINT, batch STRING) USING parquet PARTITIONED BY (batch) "
            f"CLUSTERED BY (digest) SORTED BY (digest) INTO {self.buckets} BUCKETS LOCATION '{self.path}/buckets={self.buckets}'"
        )
        if stored:
            spark.sql(f"MSCK REPAIR TABLE {self.name}")  # the batches that lie there

    def _folder(self):
        path = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        return path.getFileSystem(self.spark._jsc.hadoopConfiguration()), path

    def _stored_buckets(self) -> int | None:
        store, path = self._folder()
        names = [f.getPath().getName() for f in store.listStatus(path)] if store.exists(path) else []
        return next((int(n.split("=")[1]) for n in names if n.startswith("buckets=")), None)

    def rows(self, but: str | None = None) -> DataFrame:
        """(digest, keep_id), one row a digest, of all batches or all but one; no exchange, the buckets have it."""
        table = self.spark.table(self.name)
        if but is not None:
            table = table.filter(F.col("batch") != but)
        return table.groupBy("digest").agg(F.min("keep_id").alias("keep_id"))

    def close(self) -> None:
        """Forget the session's name for the index; its files stay."""
        self.spark.sql(f"DROP TABLE IF EXISTS {self.name}")

    def drop(self) -> None:
        self.close()
        store, path = self._folder()
        store.delete(path, True)

    def append(self, groups: DataFrame, batch: str) -> None:
        """Add what is new of ``groups`` (digest, first_id), one row a digest, as ``batch``."""
        fresh = groups.join(self.rows(but=batch).hint("merge"), "digest", "left_anti")
        fresh = durable(fresh.select("digest", F.col("first_id").alias("keep_id")), "fresh_digests")
        fresh.repartition(self.buckets, "digest").createOrReplaceTempView(view := f"fresh_{uuid.uuid4().hex}")
        self.spark.sql(f"INSERT OVERWRITE TABLE {self.name} PARTITION (batch = '{batch}') SELECT digest, keep_id FROM {view}")
        self.spark.catalog.dropTempView(view)
        self.spark.catalog.refreshTable(self.name)

    def ingest(self, docs: DataFrame, batch: str | None = None) -> DataFrame:
        """Add a batch; return a verdict per row of it: doc_id, keep_id, group_size, kept, text_sha256.

        ``group_size`` counts the rows of this batch.  A row is kept if its id
        stands for its digest, so a text that an earlier batch brought is not.
        Give a ``batch`` name of letters, digits and marks to be able to run it again.
        """
        rows = durable(digests(docs), "digests")
        groups = _groups(rows)
        self.append(groups, batch or uuid.uuid4().hex)
        return _verdicts(rows, groups, self)


def _groups(rows: DataFrame) -> DataFrame:
    found = rows.groupBy("digest").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("group_size"))
    return durable(found, "digest_groups")


def _verdicts(rows: DataFrame, groups: DataFrame, index: DigestIndex) -> DataFrame:
    # Both sides have one row per digest, so no key is hot here.
    stands = durable(groups.join(index.rows().hint("merge"), "digest").select("digest", "keep_id", "group_size"), "digest_stands")
    # Two plain exchanges under the join: a digest with very many rows is split by AQE.
    return rows.join(stands, "digest").select(
        "doc_id",
        "keep_id",
        "group_size",
        F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )


def exact_duplicates(docs: DataFrame, index: DigestIndex | None = None, batches: int = BATCHES) -> DataFrame:
    """Verdicts for one table, fed to an index in batches by ascending doc_id.

    Each batch but the first meets the digests of those before it; as the ids
    ascend, the id that a digest came with first is its smallest.  Without an
    ``index`` the table has one of its own, deleted once the verdicts are settled.
    """
    own = index or DigestIndex(docs.sparkSession)
    rows = durable(digests(docs), "digests")
    # Nulls come last, in the last batch.
    cuts = rows.select(F.percentile_approx("doc_id", [i / batches for i in range(1, batches)], 1000).alias("c")).first()["c"] or []
    bounds = [None, *sorted(set(cuts)), None]
    for i, (low, high) in enumerate(zip(bounds, bounds[1:], strict=False)):
        part = rows
        if low is not None:
            part = part.filter((F.col("doc_id") > low) | F.col("doc_id").isNull())
        if high is not None:
            part = part.filter(F.col("doc_id") <= high)
        own.append(part.groupBy("digest").agg(F.min("doc_id").alias("first_id")), f"part-{i:04d}")
    out = _verdicts(rows, _groups(rows), own)
    if index is None:
        own.drop()  # the verdicts no longer read it
    return out


def keep_first(docs: DataFrame) -> DataFrame:
    """``docs`` with one row left of each group of equal texts; columns as given."""
    columns = docs.columns
    # Dealt out by id and digest: the copies of one text are then spread, and
    # dropDuplicates finds its rows where the join left them.
    row_id = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    keys = exact_duplicates(docs).filter("kept").select(row_id.alias("__id"), F.unhex("text_sha256").alias("__digest"))
    marked = docs.select(F.struct(*columns).alias("row"), row_id.alias("__id"), F.unhex(text_digest()).alias("__digest"))
    return marked.join(keys, ["__id", "__digest"], "left_semi").dropDuplicates(["__id", "__digest"]).select("row.*")
