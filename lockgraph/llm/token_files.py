"""Token ids as Arrow files of equal-length sequences.

A corpus is a folder of shards in document order.  A shard is one Arrow file
whose record batches hold two fixed-size lists per row: ``ids`` (one sequence)
and ``mask`` (true for a token, false for the fill of the last sequence).  Batches all
have the same number of rows but the last, so sequence ``i`` is row
``i % rows`` of batch ``i // rows``: a memory map finds it without decoding or
copying anything.  Beside it lies a small Arrow file with a row per document
(doc_id, first token in the shard, number of tokens).

Texts are dealt out by ranges of doc_id and sorted once; a task streams its
range into a shard, so neither a document list nor a token stream is held in
memory.  A task writes under a name of its own and only shards that a finished
task reports are read, so a lost executor costs its running tasks alone.

Defined cases: null and empty texts are the end id alone; null ids come first;
rows that share a doc_id follow each other, ordered by text; an empty table is
no shards; other columns are passed over.
"""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable, scratch_path
from lockgraph.functions.ranking import offsets_by
from lockgraph.llm.common import text_or_empty
from lockgraph.llm.tokens import default_vocabulary, encoder

SEQUENCE_TOKENS, END_ID, BATCH_ROWS = 2048, 2, 256


def _filesystem(uri: str):
    """(file system, path) of a folder that all nodes see."""
    from pyarrow import fs

    if "://" not in uri and not uri.startswith("file:"):
        return fs.LocalFileSystem(), uri
    if uri.startswith("file:"):
        return fs.LocalFileSystem(), "/" + uri[5:].lstrip("/")
    return fs.FileSystem.from_uri(uri)


class ShardWriter:
    """Streams token ids into one shard."""

    def __init__(self, store, path: str, sequence: int, wide: bool):
        import numpy as np
        import pyarrow as pa

        self.pa, self.np, self.sequence = pa, np, sequence
        self.kind = np.dtype("<u4" if wide else "<u2")
        item = pa.uint32() if wide else pa.uint16()
        self.schema = pa.schema([("ids", pa.list_(item, sequence)), ("mask", pa.list_(pa.bool_(), sequence))])
        self.sink = store.open_output_stream(path, compression=None)
        self.file = pa.ipc.new_file(self.sink, self.schema)
        self.held: list = []
        self.n_held = self.n_tokens = 0
        self.batch_tokens = BATCH_ROWS * sequence

    def add(self, ids) -> None:
        self.held.append(ids.astype(self.kind))
        self.n_held += len(ids)
        self.n_tokens += len(ids)
        if self.n_held >= self.batch_tokens:
            stream = self.np.concatenate(self.held)
            whole = len(stream) // self.batch_tokens * self.batch_tokens
            for at in range(0, whole, self.batch_tokens):
                self._batch(stream[at : at + self.batch_tokens], self.batch_tokens)
            self.held, self.n_held = [stream[whole:]], len(stream) - whole

    def _batch(self, ids, tokens: int) -> None:
        pa, np = self.pa, self.np
        rows = -(-tokens // self.sequence)
        full = np.zeros(rows * self.sequence, dtype=self.kind)
        full[:tokens] = ids
        mask = np.arange(len(full)) < tokens
        lists = [pa.FixedSizeListArray.from_arrays(pa.array(x), self.sequence) for x in (full, mask)]
        self.file.write_batch(pa.RecordBatch.from_arrays(lists, schema=self.schema))

    def close(self) -> None:
        if self.n_held:
            self._batch(self.np.concatenate(self.held), self.n_held)
        self.file.close()
        self.sink.close()


class Shard:
    """Random access to a shard through a memory map (or a read, off local disks)."""

    def __init__(self, store, path: str):
        import pyarrow as pa
        from pyarrow import fs

        local = isinstance(store, fs.LocalFileSystem)
        self.source = pa.memory_map(path) if local else store.open_input_file(path)
        self.file = pa.ipc.open_file(self.source)
        self.sequence = self.file.schema.field("ids").type.list_size
        self.at, self.batch = -1, None

    def _column(self, batch: int, name: str):
        if self.at != batch:
            self.at, self.batch = batch, self.file.get_batch(batch)
        return self.batch.column(name).flatten()

    def sequence_at(self, i: int):
        """(ids, mask) of sequence ``i``: Arrow views of the map; the mask has a bit a token."""
        batch, row = divmod(i, BATCH_ROWS)
        return tuple(self._column(batch, c).slice(row * self.sequence, self.sequence) for c in ("ids", "mask"))

    def tokens(self, start: int, n: int):
        """Yield views that together are tokens ``start`` to ``start + n``."""
        per = BATCH_ROWS * self.sequence
        while n:
            batch, lo = divmod(start, per)
            part = self._column(batch, "ids").to_numpy(zero_copy_only=True)[lo : lo + n]
            yield part
            start, n = start + len(part), n - len(part)


def write_corpus(docs: DataFrame, folder: str, vocabulary: str | None = None, sequence: int = SEQUENCE_TOKENS, end_id: int = END_ID) -> DataFrame:
    """Write ``docs`` below ``folder``; return shard (ascending), path, n_docs, n_tokens."""
    spark = docs.sparkSession
    vocabulary = vocabulary or default_vocabulary()

    def write(batches):
        import contextlib

        import numpy as np
        import pyarrow as pa
        from pyspark import TaskContext

        encoding = encoder(vocabulary)
        store, base = _filesystem(folder)
        store.create_dir(base, recursive=True)
        shard = TaskContext.get().partitionId()
        path = f"{base}/{shard:08d}-{uuid.uuid4().hex}.arrow"
        index_schema = pa.schema([("doc_id", pa.int64()), ("start", pa.int64()), ("n_tokens", pa.int64())])
        n_docs, writer, end = 0, None, end_id.to_bytes(4, "little")
        with contextlib.ExitStack() as stack:
            for batch in batches:
                if not batch.num_rows:
                    continue
                if writer is None:
                    writer = ShardWriter(store, path, sequence, wide=max(encoding.size, end_id + 1) > 1 << 16)
                    stack.callback(writer.close)
                    index = stack.enter_context(store.open_output_stream(f"{path}.docs", compression=None))
                    index = stack.enter_context(pa.ipc.new_file(index, index_schema))
                starts, counts = [], []
                for text in batch.column(1).to_pylist():
                    ids = np.frombuffer(encoding.encode(text) + end, dtype="<u4")
                    starts.append(writer.n_tokens)
                    counts.append(len(ids))
                    writer.add(ids)
                n_docs += batch.num_rows
                index.write_batch(pa.RecordBatch.from_arrays([batch.column(0), pa.array(starts, pa.int64()), pa.array(counts, pa.int64())], schema=index_schema))
        if writer is not None:
            yield pa.RecordBatch.from_pydict({"shard": [shard], "path": [path], "n_docs": [n_docs], "n_tokens": [writer.n_tokens]}, pa.schema([("shard", pa.int32()), ("path", pa.string()), ("n_docs", pa.int64()), ("n_tokens", pa.int64())]))

    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    texts = docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text"))
    ordered = texts.repartitionByRange(n, "doc_id").sortWithinPartitions("doc_id", "text")
    return durable(ordered.mapInArrow(write, "shard int, path string, n_docs long, n_tokens long"), "shards")


def read_corpus(spark: SparkSession, shards: DataFrame) -> DataFrame:
    """doc_id, start, n_tokens, ids_crc32 of every document, from the files alone."""
    listed = shards.collect()  # a row per shard
    before = offsets_by({r["shard"]: r["n_tokens"] for r in listed})

    def read(batches):
        import zlib

        import numpy as np
        import pyarrow as pa

        names = ["doc_id", "start", "n_tokens", "ids_crc32"]
        for batch in batches:
            for path, offset in zip(*(batch.column(c).to_pylist() for c in ("path", "before")), strict=True):
                store, _ = _filesystem(path)
                shard = Shard(store, path)
                with store.open_input_file(f"{path}.docs") as source:
                    index = pa.ipc.open_file(source)
                    for b in range(index.num_record_batches):
                        docs = index.get_batch(b)
                        crcs = []
                        for start, count in zip(docs.column(1).to_pylist(), docs.column(2).to_pylist(), strict=True):
                            crc = 0
                            for part in shard.tokens(start, count):
                                crc = zlib.crc32(part.astype("<u4").tobytes(), crc)
                            crcs.append(crc)
                        starts = pa.array(docs.column(1).to_numpy() + np.int64(offset))
                        yield pa.RecordBatch.from_arrays([docs.column(0), starts, docs.column(2), pa.array(crcs, pa.int64())], names)

    schema = "doc_id long, start long, n_tokens long, ids_crc32 long"
    if not listed:
        return spark.createDataFrame([], schema)
    rows = spark.createDataFrame([(r["path"], before[r["shard"]]) for r in listed], "path string, before long")
    return rows.repartition(len(listed)).mapInArrow(read, schema)


def round_trip(docs: DataFrame, vocabulary: str | None = None) -> DataFrame:
    """Write ``docs`` in the format and read the files back."""
    spark = docs.sparkSession
    return read_corpus(spark, write_corpus(docs, scratch_path(spark, "token_files"), vocabulary))
