"""Near-duplicate groups: SimHash fingerprints linked through sharded BK-trees.

Two fingerprints that differ in at most ``radius`` bits agree in one of
``radius + 1`` blocks of their bits.  So the distinct fingerprints are dealt to
shards by (block, value of the block); each shard builds a BK-tree, children
keyed by their Hamming distance to the parent, and each fingerprint follows
only the edges within the radius before it is added.  A shard gives out the
links of a spanning forest, never all pairs.

A shard over ``LEAF`` fingerprints is dealt out again by blocks of the bits
that its members may still differ in.  Each time a third of the free bits is
fixed, so after a few rounds a shard cannot hold more than 2**(free bits): that
bound, not the data, ends the rounds.  Trees therefore have a proven size and
stay with their shard; nothing is broadcast.

Defined cases: a null or blank text has fingerprint zero and is linked as any
other; repeated rows are documents of their own; the smallest doc_id of a group
names it (null only if it has no other); an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.llm.common import text_or_empty
from lockgraph.plans.components import component_labels

SHINGLE_WORDS, RADIUS, BITS, SEED = 3, 2, 64, 42
#: Fingerprints of a shard before it is dealt out again.
LEAF = 2048


def fingerprint(text: bytes, words_in_shingle: int = SHINGLE_WORDS) -> int:
    """Bit i is set if it is set in over half of the shingles' hashes."""
    import numpy as np
    import xxhash

    words = text.lower().split()  # bytes: A-Z alone, ASCII white space alone
    if not words:
        return 0
    h = xxhash.xxh64_intdigest
    grams = (
        map(b" ".join, zip(*(words[i:] for i in range(words_in_shingle)), strict=False))
        if len(words) >= words_in_shingle
        else [b" ".join(words)]
    )
    return majority_bits(np.array([h(g, SEED) for g in grams], dtype="<u8"))


def majority_bits(hashes) -> int:
    """Bit i is set if it is set in over half of the hashes."""
    import numpy as np

    hashes = np.ascontiguousarray(hashes, dtype="<u8")
    ones = np.zeros(BITS, dtype=np.int64)
    for at in range(0, len(hashes), 1 << 16):
        part = hashes[at : at + (1 << 16)]
        ones += np.unpackbits(part.view(np.uint8).reshape(-1, 8), axis=1, bitorder="little").sum(axis=0, dtype=np.int64)
    return int(np.packbits(2 * ones > len(hashes), bitorder="little").view("<u8")[0])


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, the fingerprint as a signed LONG, a hash of the text; narrow, no shuffle."""

    def run(batches):
        import pyarrow as pa

        for batch in batches:
            prints = [fingerprint(t.as_buffer().to_pybytes()) for t in batch.column(1)]
            signed = [p - (1 << 64) if p >> 63 else p for p in prints]
            columns = [batch.column(0), pa.array(signed, pa.int64()), batch.column(2)]
            yield pa.RecordBatch.from_arrays(columns, ["doc_id", "fp", "text_hash"])

    texts = docs.select(
        F.col("doc_id").cast("long"), text_or_empty().cast("binary").alias("text"), text_hash().alias("text_hash")
    )
    return texts.mapInArrow(run, "doc_id long, fp long, text_hash long")


def text_hash() -> Column:
    return F.xxhash64(text_or_empty())


class BKTree:
    """Integers under Hamming distance; a node is [value, children by distance]."""

    def __init__(self):
        self.root: list | None = None

    def add(self, value: int) -> None:
        if self.root is None:
            self.root = [value, {}]
            return
        node = self.root
        while d := (node[0] ^ value).bit_count():
            nxt = node[1].get(d)
            if nxt is None:
                node[1][d] = [value, {}]
                return
            node = nxt

    def within(self, value: int, radius: int) -> list[int]:
        found, stack = [], [self.root] if self.root else []
        while stack:
            at, children = stack.pop()
            d = (at ^ value).bit_count()
            if d <= radius:
                found.append(at)
            if len(children) <= 2 * radius + 1:
                stack += [c for e, c in children.items() if d - radius <= e <= d + radius]
            else:
                stack += [children[e] for e in range(d - radius, d + radius + 1) if e in children]
        return found


def forest_links(values: list[int], radius: int) -> list[tuple[int, int]]:
    """Links of a spanning forest of the pairs within ``radius``."""
    tree, parent, links = BKTree(), {}, []

    def root(v: int) -> int:
        while parent[v] != v:
            parent[v] = v = parent[parent[v]]
        return v

    for v in values:
        parent[v] = v
        for near in tree.within(v, radius):
            a, b = root(v), root(near)
            if a != b:
                parent[max(a, b)] = min(a, b)
                links.append((v, near))
        tree.add(v)
    return links


def block_masks(path: int, level: int, radius: int) -> tuple[int, int]:
    """(bits fixed, bits free) after ``level`` choices of a block, coded in ``path``."""
    choices = []
    for _ in range(level):
        path, c = divmod(path, radius + 1)
        choices.append(c)
    free = list(range(BITS))
    for c in reversed(choices):
        k = len(free)
        lo, hi = c * k // (radius + 1), (c + 1) * k // (radius + 1)
        free = free[:lo] + free[hi:]
    mask = sum(1 << b for b in free)
    return ((1 << BITS) - 1) ^ mask, mask


def _signed(x: int) -> int:
    return x - (1 << 64) if x >> 63 else x


def links(prints: DataFrame, radius: int = RADIUS, leaf: int = LEAF) -> DataFrame:
    """(a, b): links that connect exactly the distinct ``fp`` that chains of near ones connect."""
    ways, level = radius + 1, 1
    todo = prints.select("fp", F.lit(0).alias("path"))
    shards = None
    while True:
        masks = F.array(*[F.lit(_signed(block_masks(p, level, radius)[0])) for p in range(ways**level)])
        dealt = todo.select(
            "fp", F.explode(F.array(*[F.col("path") * ways + i for i in range(ways)])).alias("path")
        ).withColumn("value", F.col("fp").bitwiseAND(F.element_at(masks, F.col("path") + 1)))
        dealt = durable(dealt, f"shards{level}")
        counts = durable(dealt.groupBy("path", "value").count().filter("count > 1"), f"shard_sizes{level}")
        # Enough blocks fixed: a shard cannot outgrow the leaf by much any more.
        last = max(bin(block_masks(p, level, radius)[1]).count("1") for p in range(ways**level)) <= 14
        fits = F.col("count") <= leaf
        own = dealt.join(counts if last else counts.filter(fits), ["path", "value"]).select("path", "value", "fp")
        shards = own if shards is None else shards.unionByName(own)
        if last or not counts.filter(~fits).limit(1).count():
            break
        todo = dealt.join(counts.filter(~fits), ["path", "value"], "left_semi").select("fp", "path")
        level += 1

    def connect(batches):
        import pyarrow as pa

        for batch in batches:
            found = [x for fps in batch.column(0).to_pylist() for x in forest_links([f & ((1 << 64) - 1) for f in fps], radius)]
            a, b = ([_signed(x[i]) for x in found] for i in (0, 1))
            yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    # Bounded by ``leaf`` or by the free bits, so collecting a shard is safe.
    grouped = shards.groupBy("path", "value").agg(F.array_sort(F.collect_list("fp")).alias("fps")).select("fps")
    return grouped.mapInArrow(connect, "a long, b long")


def near_duplicates(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """doc_id, fingerprint, component_id, group_size, class, text_hash for every document."""
    prints = durable(fingerprints(docs), "fingerprints")
    distinct = durable(
        prints.groupBy("fp").agg(F.min("doc_id").alias("first_id"), F.count(F.lit(1)).alias("n")), "distinct_prints"
    )
    found = durable(links(distinct, radius), "print_links")
    labels = component_labels(found.select(F.col("a").alias("src"), F.col("b").alias("dst")))
    class_of = durable(
        distinct.join(labels.withColumnRenamed("id", "fp"), "fp", "left").select(
            "fp", "first_id", "n", F.coalesce("component", "fp").alias("class")
        ),
        "print_classes",
    )
    # A class has few fingerprints next to its documents: both sums are of numbers.
    heads = class_of.groupBy("class").agg(F.min("first_id").alias("component_id"), F.sum("n").alias("group_size"))
    named = durable(class_of.join(heads, "class").select("fp", "class", "component_id", "group_size"), "print_heads")
    # Two plain exchanges under the join: a fingerprint with very many rows is split by AQE.
    return prints.join(named, "fp").select(
        "doc_id",
        F.lower(F.lpad(F.hex("fp"), 16, "0")).alias("fingerprint"),
        "component_id",
        "group_size",
        "class",
        "text_hash",
    )


def keep_one(docs: DataFrame, radius: int = RADIUS) -> DataFrame:
    """``docs`` with one document left of each near-duplicate group; columns as given.

    The document with the smallest doc_id stays; where rows share that id, the
    one whose text has the smallest hash, and one of those that repeat it.
    """
    columns = docs.columns
    row_id = F.coalesce(F.col("doc_id"), F.lit(-(1 << 63)))
    keys = (
        near_duplicates(docs, radius)
        .filter(F.col("doc_id").eqNullSafe(F.col("component_id")))
        .groupBy("class", row_id.alias("__id"))
        .agg(F.min("text_hash").alias("__text"))
        .select("__id", "__text")
    )
    marked = docs.select(F.struct(*columns).alias("row"), row_id.alias("__id"), text_hash().alias("__text"))
    return marked.join(keys, ["__id", "__text"], "left_semi").dropDuplicates(["__id", "__text"]).select("row.*")
