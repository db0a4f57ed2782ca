"""Best-fit packing planned on a histogram of lengths.

Documents become pieces of at most ``size`` tokens.  Only the number of pieces
of each length (at most ``size`` numbers, whatever the corpus) reaches the
driver, where best-fit-decreasing runs over counts: all pieces of one length go
in one step to all sequences with the same room left.  The plan says which ranks
within a length go to which sequences; each piece then takes the slot of its
rank, so no group of equal lengths meets in one task.

Ranks come from two levels: a task numbers its pieces per length as it makes
them, and one count per (length, task) is summed up in a window.

Defined cases: null and empty texts are the end id alone; repeated rows are
documents of their own; a null doc_id is carried along; an empty table gives no
rows; other columns are passed over.
"""

from __future__ import annotations

from collections import defaultdict

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.llm.common import text_or_empty
from lockgraph.llm.tokens import default_vocabulary, encoder

SEQUENCE_TOKENS, END_ID = 2048, 0


def cut_points(n: int, size: int) -> list[tuple[int, int]]:
    """(start, length) of the pieces of ``n`` tokens: whole ones, the first takes the rest."""
    if n <= size:
        return [(0, n)]
    first = n % size or size
    return [(0, first), *((s, size) for s in range(first, n, size))]


def plan(histogram: dict[int, int], size: int) -> tuple[list[tuple[int, int, int, int, int, int]], int]:
    """Best-fit-decreasing over counts.

    Returns rows (length, first_rank, count, first_sequence, per_sequence,
    offset) and the number of sequences: of the pieces of that length, those of
    rank first_rank + i sit in sequence first_sequence + i // per_sequence at
    offset + (i % per_sequence) * length.  Sequences that are alike are kept as
    runs of neighbouring numbers, so the work follows the lengths, not the pieces.
    """
    rows: list[tuple[int, int, int, int, int, int]] = []
    open_runs: dict[int, list[tuple[int, int]]] = defaultdict(list)  # room left -> runs (first, count)
    made = 0
    for length in sorted(histogram, reverse=True):
        left, rank = histogram[length], 0
        for room in sorted(r for r, runs in open_runs.items() if r >= length and runs):
            each = room // length
            runs = open_runs[room]
            while left and runs:
                first, count = runs.pop()
                full = min(count, left // each)
                if full:
                    rows.append((length, rank, full * each, first, each, size - room))
                    rank, left = rank + full * each, left - full * each
                    open_runs[room - each * length].append((first, full))
                if full < count and left:  # fewer than one sequence takes
                    rows.append((length, rank, left, first + full, each, size - room))
                    open_runs[room - left * length].append((first + full, 1))
                    rank, left, full = rank + left, 0, full + 1
                if full < count:
                    runs.append((first + full, count - full))
            if not left:
                break
        if left:
            each = size // length
            full, rest = divmod(left, each)
            rows.append((length, rank, left, made, each, 0))
            if full:
                open_runs[size - each * length].append((made, full))
            if rest:
                open_runs[size - rest * length].append((made + full, 1))
            made += full + bool(rest)
    return rows, made


def pieces(docs: DataFrame, size: int, end_id: int, vocabulary: str, with_ids: bool = False) -> DataFrame:
    """A row per piece, with its task's number for it among the pieces of its length."""

    def cut(batches):
        import zlib
        from collections import Counter

        import pyarrow as pa
        from pyspark import TaskContext

        encode, end = encoder(vocabulary).encode, end_id.to_bytes(4, "little")
        shard, seen = TaskContext.get().partitionId(), Counter()
        for batch in batches:
            out: list[tuple] = []
            pa.default_memory_pool().release_unused()  # what earlier batches took
            for doc_id, text in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                ids = encode(text.as_py()) + end
                for k, (start, n) in enumerate(cut_points(len(ids) // 4, size)):
                    own = ids[4 * start : 4 * (start + n)]
                    out.append((doc_id, k, start, n, zlib.crc32(own), shard, seen[n], *([own] if with_ids else [])))
                    seen[n] += 1
            if out:
                yield pa.RecordBatch.from_arrays(
                    [pa.array(c, t) for c, t in zip(zip(*out, strict=True), types(), strict=False)], names
                )

    def types():
        import pyarrow as pa

        return [pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.binary()]

    schema = "doc_id long, piece int, start long, length long, ids_crc32 long, shard int, nth long"
    schema += ", ids binary" if with_ids else ""
    names = [c.split()[0] for c in schema.split(", ")]
    return docs.select(F.col("doc_id").cast("long"), text_or_empty().alias("text")).mapInArrow(cut, schema)


def pack(
    docs: DataFrame,
    size: int = SEQUENCE_TOKENS,
    end_id: int = END_ID,
    vocabulary: str | None = None,
    with_ids: bool = False,
) -> DataFrame:
    """Place every piece: doc_id, piece, start, length, ids_crc32, sequence_id, offset (, ids)."""
    spark = docs.sparkSession
    made = durable(pieces(docs, size, end_id, vocabulary or default_vocabulary(), with_ids), "pieces")
    counts = durable(made.groupBy("length", "shard").agg(F.count(F.lit(1)).alias("n")), "piece_counts")
    # One row per length and task; the pieces themselves stay where they are.
    before = counts.withColumn(
        "before",
        F.sum("n").over(Window.partitionBy("length").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)),
    ).select("length", "shard", F.coalesce("before", F.lit(0)).alias("before"))
    histogram = {r[0]: r[1] for r in counts.groupBy("length").agg(F.sum("n")).collect()}  # at most ``size`` rows
    rows, _ = plan(histogram, size)
    slots = sorted((length, rank, first, each, offset) for length, rank, _, first, each, offset in rows)

    def place(batches):
        import numpy as np
        import pyarrow as pa

        # Ranks of all lengths on one line: a length starts where the shorter ones end.
        base, at = {}, 0
        for length in sorted(histogram):
            base[length] = at
            at += histogram[length]
        keys = np.array([base[s[0]] + s[1] for s in slots], dtype=np.int64)
        table = np.array(slots, dtype=np.int64).reshape(-1, 5)
        bases = np.zeros(size + 1, dtype=np.int64)
        for length, b in base.items():
            bases[length] = b
        for batch in batches:
            length = batch.column("length").to_numpy()
            rank = batch.column("nth").to_numpy() + batch.column("before").to_numpy()
            slot = table[np.searchsorted(keys, bases[length] + rank, side="right") - 1]
            nth = rank - slot[:, 1]
            done = {
                "sequence_id": pa.array(slot[:, 2] + nth // slot[:, 3]),
                "offset": pa.array(slot[:, 4] + nth % slot[:, 3] * length),
            }
            columns = [done[c] if c in done else batch.column(c) for c in out_names]
            yield pa.RecordBatch.from_arrays(columns, out_names)

    out_schema = "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long"
    out_schema += ", ids binary" if with_ids else ""
    out_names = [c.split()[0] for c in out_schema.split(", ")]
    if not histogram:
        return spark.createDataFrame([], out_schema)
    # The counts are far smaller than the pieces; the planner picks the join by their size.
    return made.join(before, ["length", "shard"]).mapInArrow(place, out_schema)


def packed_sequences(docs: DataFrame, size: int = SEQUENCE_TOKENS, end_id: int = END_ID, vocabulary: str | None = None) -> DataFrame:
    """The sequences themselves: sequence_id, n_tokens, ids (little-endian 32-bit), doc_ids, lengths.

    A sequence holds at most ``size`` tokens, so a group here is bounded.
    """
    placed = pack(docs, size, end_id, vocabulary, with_ids=True)
    parts = F.array_sort(F.collect_list(F.struct("offset", "doc_id", "piece", "length", "ids")))
    return placed.groupBy("sequence_id").agg(parts.alias("p")).select(
        "sequence_id",
        F.aggregate("p.length", F.lit(0).cast("long"), lambda a, x: a + x).alias("n_tokens"),
        F.aggregate("p.ids", F.lit(b""), lambda a, x: F.concat(a, x)).alias("ids"),
        F.col("p.doc_id").alias("doc_ids"),
        F.col("p.length").alias("lengths"),
    )
