"""Tables that outlive the executors that wrote them.

A loop whose lineage grows has to be cut, and a cut has to survive a lost
executor, so nothing here is kept in executor storage.  ``durable`` writes a
Parquet table below ``spark.checkpoint.dir`` (a folder that all nodes see) and
reads it back: columnar, compressed, with sizes that the planner knows.
"""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

_own: dict[str, str] = {}


def shared_dir(spark: SparkSession) -> str:
    """The folder for scratch tables: the session's, else one of our own."""
    given = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if given:
        return given.rstrip("/")
    app = spark.sparkContext.applicationId
    if app not in _own:
        if spark.sparkContext.master.startswith("local[") or spark.sparkContext.master == "local":
            _own[app] = tempfile.mkdtemp(prefix="lockgraph-")
            atexit.register(shutil.rmtree, _own[app], ignore_errors=True)
        else:
            _own[app] = f"{spark.conf.get('spark.sql.warehouse.dir').rstrip('/')}/_scratch/{app}"
    return _own[app]


def scratch_path(spark: SparkSession, name: str) -> str:
    return f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}"


def durable(df: DataFrame, name: str = "t", partition_by: list[str] | None = None) -> DataFrame:
    """Write ``df`` once, return the written table."""
    spark = df.sparkSession
    path = scratch_path(spark, name)
    writer = df.write.option("compression", "zstd")
    if partition_by:
        writer = writer.partitionBy(*partition_by)
    writer.parquet(path)
    out = spark.read.schema(df.schema).parquet(path)
    out._durable_path = path  # for discard
    return out


def discard(*tables: DataFrame | None) -> None:
    """Delete what ``durable`` returned; nothing may read it any more.  Other tables are left alone."""
    for table in tables:
        path = getattr(table, "_durable_path", None)
        if path is not None:
            Folder(table.sparkSession, path).delete()


class Folder:
    """A folder in whatever store Spark keeps its tables in."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path
        self._path = spark._jvm.org.apache.hadoop.fs.Path(path)
        self._store = self._path.getFileSystem(spark._jsc.hadoopConfiguration())

    def names(self) -> list[str]:
        return sorted(f.getPath().getName() for f in self._store.listStatus(self._path)) if self._store.exists(self._path) else []

    def size(self) -> int:
        """Bytes of all files below."""
        return self._store.getContentSummary(self._path).getLength() if self._store.exists(self._path) else 0

    def delete(self) -> None:
        self._store.delete(self._path, True)

    def write_text(self, name: str, text: str) -> None:
        """Written under another name and moved, so that no half of it is ever read."""
        make = self.spark._jvm.org.apache.hadoop.fs.Path
        draft, final = make(self._path, f"_{name}.{uuid.uuid4().hex}"), make(self._path, name)
        out = self._store.create(draft, True)
        out.write(bytearray(text.encode()))
        out.close()
        self._store.delete(final, False)
        self._store.rename(draft, final)

    def read_text(self, name: str) -> str:
        source = self._store.open(self.spark._jvm.org.apache.hadoop.fs.Path(self._path, name))
        try:
            return bytes(source.readAllBytes()).decode()
        finally:
            source.close()
