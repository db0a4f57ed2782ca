"""Near copies by SimHash prints in BK-trees and what the texts share: a Jaccard index of word runs of ``LEAST`` or more.

The prints are those of ``simhash`` over runs of five words, each run once, and
the trees are its trees.  Texts at the least likeness differ in some 10 of 64
bits, up to 20 and more; at such a radius the bit blocks that ``simhash`` deals
its shards by would be of two or three bits.  Shards are therefore dealt by
min-wise hashes, ``BANDS`` bands of ``ROWS``: two texts at the least likeness
have no band in common with probability (1 - 0.8**5)**40, about 1e-7, and less
above it.  Each document is first compared with the smallest one of its shard,
which joins large groups in as many pairs as they have documents.  The shards
whose documents are still in several parts grow BK-trees of their prints; each
document outside the shard's largest part follows the edges within ``RADIUS``
to every print close to its own, and those of other parts are compared exactly,
run by run, where the tree is.  A shard gives out the links of a spanning
forest, never all pairs, and no candidate is passed over.

A shard over ``LEAF`` documents is cut into chunks, and every chunk of those
that ask meets every chunk's tree, so a task's share stays bounded while all
pairs of the shard are still met.

Defined cases: words are split and lowered as for the fingerprints of
``simhash``; a text of fewer than ``RUN_WORDS`` words is one run; null and blank
texts are alike; groups are chains of near copies; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.llm.common import text_or_empty
from lockgraph.llm.simhash import BKTree, majority_bits, text_hash
from lockgraph.plans.components import component_labels

RUN_WORDS, SEED = 5, 42
#: Least likeness, as a fraction of whole numbers so that the comparison is exact.
LEAST = (4, 5)
BANDS, ROWS = 40, 5
#: Bits that prints of a candidate pair may differ in: five deviations beyond what the least likeness leads to.
RADIUS = 24
#: Documents of a tree, and of those that ask it, about.
LEAF = 256


def run_hashes(text: bytes):
    """The distinct hashes of the text's word runs."""
    import numpy as np
    import xxhash

    words = text.lower().split()
    h = xxhash.xxh64_intdigest
    if len(words) < RUN_WORDS:
        return np.array([h(b" ".join(words), SEED)], dtype=np.uint64)
    runs = map(b" ".join, zip(*(words[i:] for i in range(RUN_WORDS)), strict=False))
    return np.unique(np.fromiter((h(r, SEED) for r in runs), dtype=np.uint64))


def bands(docs: DataFrame) -> DataFrame:
    """(band, key, print): the bands of each document, with its SimHash print; narrow, no shuffle."""

    def run(batches):
        import numpy as np
        import pyarrow as pa
        import xxhash

        rng = np.random.default_rng(SEED)
        top = np.iinfo(np.uint64).max
        times = rng.integers(0, top, BANDS * ROWS, dtype=np.uint64) | np.uint64(1)
        plus = rng.integers(0, top, BANDS * ROWS, dtype=np.uint64)
        for batch in batches:
            found, prints = np.empty((batch.num_rows, BANDS), dtype=np.uint64), np.empty(batch.num_rows, dtype=np.uint64)
            for i, text in enumerate(batch.column(1)):
                hashes, low = run_hashes(text.as_buffer().to_pybytes()), np.full(BANDS * ROWS, top, dtype=np.uint64)
                for at in range(0, len(hashes), 1024):
                    np.minimum(low, (hashes[at : at + 1024, None] * times + plus).min(axis=0), out=low)
                prints[i] = majority_bits(hashes)
                raw = low.tobytes()
                found[i] = [xxhash.xxh64_intdigest(raw[8 * ROWS * b : 8 * ROWS * (b + 1)], b) for b in range(BANDS)]
            keys = np.repeat(batch.column(0).to_numpy(zero_copy_only=False), BANDS)
            each = pa.array(np.repeat(prints, BANDS).view(np.int64))
            yield pa.RecordBatch.from_arrays([pa.array(found.reshape(-1).view(np.int64)), pa.array(keys, pa.int64()), each], ["band", "key", "print"])

    return docs.select("key", F.col("text").cast("binary")).mapInArrow(run, "band long, key long, print long")


def run_sets(docs: DataFrame) -> DataFrame:
    """(key, runs): the sorted run hashes of each text, eight bytes each."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            sets = [run_hashes(t.as_buffer().to_pybytes()).tobytes() for t in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(sets, pa.binary())], ["key", "runs"])

    return docs.select("key", F.col("text").cast("binary")).mapInArrow(run, "key long, runs binary")


def blocks(named: DataFrame, leaf: int = LEAF) -> DataFrame:
    """(band, probe, chunk, key, print, part, minor, member, asks): the shards of several parts, cut so that all their pairs meet.

    Of shards that hold the same documents one is taken.  A minor document is
    one outside the shard's largest part.  A block holds a chunk of the shard's
    documents, its members, and a chunk of the minor ones, which ask.
    """
    parts = named.groupBy("band", "part").agg(F.count(F.lit(1)).alias("n"), F.bit_xor("key").alias("x"), F.bit_xor(F.xxhash64("key")).alias("y"))
    shards = parts.groupBy("band").agg(
        F.max(F.struct("n", "part")).alias("main"), F.count(F.lit(1)).alias("parts"), F.sum("n").alias("n"), F.bit_xor("x").alias("x"), F.bit_xor("y").alias("y")
    )
    shards = shards.filter("parts > 1").groupBy("n", "x", "y").agg(F.min(F.struct("band", "main")).alias("s"))
    shards = shards.select(
        "s.band", "s.main.part", F.ceil((F.col("n") - F.col("s.main.n")) / leaf).cast("int").alias("probes"), F.ceil(F.col("n") / leaf).cast("int").alias("chunks")
    ).withColumnRenamed("part", "main")
    own = named.join(shards, "band").withColumn("minor", F.col("part") != F.col("main"))
    own = own.withColumn("p", F.expr("int(pmod(xxhash64(key, band, 1), probes))")).withColumn("c", F.expr("int(pmod(xxhash64(key, band, 2), chunks))"))
    place = """concat(
        transform(sequence(0, probes - 1), i -> named_struct('probe', i, 'chunk', c, 'member', true, 'asks', minor AND i = p)),
        filter(transform(sequence(0, chunks - 1), i -> named_struct('probe', p, 'chunk', i, 'member', false, 'asks', true)), s -> minor AND s.chunk <> c))"""
    return own.select("band", "key", "print", "part", "minor", F.explode(F.expr(place)).alias("at")).select(
        "band", "at.probe", "at.chunk", "key", "print", "part", "minor", "at.member", "at.asks"
    )


def forest(key, prints, part, minor, member, asks, sets) -> list[tuple[int, int]]:
    """Links of near copies that connect all parts of a block that its near copies connect."""
    import numpy as np

    tree, having = BKTree(), {}
    for i in np.flatnonzero(member).tolist():
        if prints[i] not in having:
            tree.add(prints[i])
        having.setdefault(prints[i], []).append(i)
    sizes, label, found = np.array([len(s) for s in sets]), part.copy(), []
    for i in np.flatnonzero(asks).tolist():
        near = np.array([j for p in tree.within(prints[i], RADIUS) for j in having[p]], dtype=np.int64)
        # Of two minor documents the smaller one asks.  Texts too unlike in length cannot be near copies.
        near = near[(label[near] != label[i]) & (~minor[near] | (key[near] > key[i]))]
        near = near[LEAST[1] * np.minimum(sizes[near], sizes[i]) >= LEAST[0] * np.maximum(sizes[near], sizes[i])]
        if not len(near):
            continue
        others, mine = np.concatenate([sets[j] for j in near]), sets[i]
        hits = mine[np.minimum(np.searchsorted(mine, others), len(mine) - 1)] == others
        both = np.add.reduceat(hits, np.cumsum(sizes[near]) - sizes[near], dtype=np.int64)
        for j in near[both * LEAST[1] >= LEAST[0] * (sizes[near] + sizes[i] - both)].tolist():
            if label[j] != label[i]:
                label[label == label[j]] = label[i]
                found.append((int(key[i]), int(key[j])))
    return found


def tree_links(dealt: DataFrame) -> DataFrame:
    """(src, dst): the links that the trees of the blocks find; ``dealt`` has a row's ``runs`` too."""
    order = ("band", "probe", "chunk")

    def links(rows):
        import numpy as np

        key, prints, part, minor, member, asks = (rows.column(n).to_numpy() for n in ("key", "print", "part", "minor", "member", "asks"))
        sets = [np.frombuffer(x, dtype=np.uint64) for x in rows.column("runs").to_pylist()]
        return forest(key, prints.view(np.uint64).tolist(), part, minor, member, asks, sets)

    def run(batches):
        import numpy as np
        import pyarrow as pa

        def given(found):
            return pa.RecordBatch.from_arrays([pa.array([x[k] for x in found], pa.int64()) for k in (0, 1)], ["src", "dst"])

        held = []
        for batch in batches:
            rows = pa.Table.from_batches([*held, batch])
            new = np.zeros(max(rows.num_rows - 1, 0), dtype=bool)
            for n in order:
                new |= np.diff(rows.column(n).to_numpy()) != 0
            ends = [0, *(np.flatnonzero(new) + 1).tolist()]
            yield given([x for a, b in zip(ends, ends[1:], strict=False) for x in links(rows.slice(a, b - a))])
            held = rows.slice(ends[-1]).to_batches()
        if held:
            yield given(links(pa.Table.from_batches(held)))

    return dealt.repartition(*order).sortWithinPartitions(*order).mapInArrow(run, "src long, dst long")


def close(a: str, b: str) -> Column:
    """Do two prints differ in few enough bits?"""
    return F.bit_count(F.col(a).bitwiseXOR(F.col(b))) <= RADIUS


def alike(pairs: DataFrame, docs: DataFrame) -> DataFrame:
    """The (a, b) of ``pairs`` whose texts are near copies, by exact comparison."""

    def run(batches):
        import numpy as np
        import pyarrow as pa

        last, mine = None, None
        for batch in batches:
            keep = []
            for a, s, t in zip(batch.column(0).to_pylist(), batch.column(2), batch.column(3), strict=True):
                if a != last:
                    last, mine = a, run_hashes(s.as_buffer().to_pybytes())
                other = run_hashes(t.as_buffer().to_pybytes())
                both = len(np.intersect1d(mine, other, assume_unique=True))
                keep.append(both * LEAST[1] >= LEAST[0] * (len(mine) + len(other) - both))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["src", "dst"]).filter(pa.array(keep, pa.bool_()))

    texts = docs.select("key", F.col("text").cast("binary").alias("text"))
    with_a = pairs.join(texts.select(F.col("key").alias("a"), F.col("text").alias("s")), "a")
    both = with_a.join(texts.select(F.col("key").alias("b"), F.col("text").alias("t")), "b").select("a", "b", "s", "t")
    return both.mapInArrow(run, "src long, dst long")


def groups(docs: DataFrame) -> DataFrame:
    """(id, component) for the keys of ``docs`` (key, text) that have near copies."""
    dealt = durable(bands(docs), "bands")
    heads = dealt.groupBy("band").agg(F.min(F.struct("key", "print")).alias("h"), F.max("key").alias("most")).filter("h.key < most")
    heads = heads.select("band", F.col("h.key").alias("a"), F.col("h.print").alias("print_a"))
    shared = durable(dealt.join(heads, "band").select("band", "a", "print_a", F.col("key").alias("b"), F.col("print").alias("print_b")), "shared_bands")
    first = durable(alike(shared.filter("a < b").filter(close("print_a", "print_b")).select("a", "b").distinct(), docs), "near_heads")
    labels = durable(component_labels(first), "near_labels")
    named = shared.select("band", F.col("b").alias("key"), F.col("print_b").alias("print")).distinct().join(labels.withColumnRenamed("id", "key"), "key", "left")
    named = durable(named.select("band", "key", "print", F.coalesce("component", "key").alias("part")), "named_bands")
    cut = durable(blocks(named), "tree_blocks")
    sets = run_sets(docs.join(cut.select("key").distinct(), "key", "left_semi")).dropDuplicates(["key"])
    second = durable(tree_links(cut.join(sets, "key")), "near_trees")
    return component_labels(first.unionByName(second))


def keep_one(docs: DataFrame) -> DataFrame:
    """``docs`` with one document left of each group of near copies; columns as given.

    The one with the smallest doc_id stays (a null one only if there is no
    other), of those that share it the one whose text has the smallest hash.
    """
    columns = docs.columns
    row_id = F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63)))
    rows = docs.select(row_id.alias("__id"), text_hash().alias("__text"), text_or_empty().alias("text"), F.col("doc_id").isNull().alias("no_id"))
    rows = rows.withColumn("key", F.xxhash64("__id", "__text"))
    labels = groups(rows.select("key", "text"))
    parts = rows.drop("text").join(labels.withColumnRenamed("id", "key"), "key", "left").withColumn("part", F.coalesce("component", "key"))
    keys = parts.groupBy("part").agg(F.min(F.struct("no_id", "__id", "__text")).alias("first")).select("first.__id", "first.__text")
    marked = docs.select(F.struct(*columns).alias("row"), row_id.alias("__id"), text_hash().alias("__text"))
    return marked.join(keys, ["__id", "__text"], "left_semi").dropDuplicates(["__id", "__text"]).select("row.*")
