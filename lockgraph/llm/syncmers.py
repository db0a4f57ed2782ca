"""Document fingerprints from closed syncmers, with DataFrame functions only.

Letters are words; a word of over ``LONGEST_WORD`` characters, as in scripts
without spaces, is spelt out, each character a letter.  A run of ``K`` letters is
an anchor if, of the runs of ``S`` letters inside it, one with the smallest hash
stands first or last.  Whether a run is an anchor depends on its own letters
alone, so an edit moves the anchors around it and no others.  The fingerprint is
every anchor in the order of the text, eight hex digits of its hash and eight of
the number of its first letter.

Two fingerprints are matched by place: an anchor counts as shared where the same
anchor is followed by the same next one at the same distance, so anchors that
stand in another order or further apart do not match, while a passage that has
moved as a whole does.  Likeness is the Jaccard index of these steps.

Texts are moved once, by doc_id, to meet what the next document lends: the start
that the edit takes, and its anchor hashes; the order of documents is found on
ids alone.

Defined cases: a null text is empty; fewer than ``K`` letters are one anchor, none
is the empty fingerprint; two empty fingerprints are alike (1), an empty and
another are not (0); rows that share a doc_id are ordered by a hash of their
text; of rows that repeat both, each is followed by the next of them and the last
by the document after; null ids come first; one document is its own next one; an
empty table gives no rows; other columns are passed over.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.functions.ranking import ranked
from lockgraph.llm.common import text_or_empty

K, S = 5, 2
#: Longer words are spelt out.
LONGEST_WORD = 32
LOW = (1 << 32) - 1


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """``body`` of ``value``, worked out once: a bare column would be, again and again, inside a lambda."""
    return F.element_at(F.transform(F.array(value), body), 1)


def word_hashes(text: Column) -> Column:
    """Hashes of the letters, in order."""

    def spelt(word: Column) -> Column:
        return F.when(F.length(word) > LONGEST_WORD, F.split(word, "")).otherwise(F.array(word))

    def letters(squeezed: Column) -> Column:
        words = F.split(squeezed, " ")
        return (
            F.when(squeezed == "", F.array().cast("array<string>"))
            .when(squeezed.rlike(f"(?:^| )[^ ]{{{LONGEST_WORD + 1}}}"), F.flatten(F.transform(words, spelt))).otherwise(words)
        )

    squeezed = F.trim(F.regexp_replace(text, r"[\x20\x09-\x0D]+", " "))
    return F.transform(let(squeezed, letters), lambda w: F.xxhash64(w))


def placed_anchors(hashes: Column) -> Column:
    """The closed syncmers among the word runs, in order: 32 bits of hash above 32 bits of place."""
    inner = K - S + 1  # runs of S words inside one of K

    def long_enough(words: Column) -> Column:
        # Runs of S = 2 words: neighbours combined, one hash a position; the last has no neighbour.
        return let(F.zip_with(words, F.slice(words, S, F.size(words)), lambda a, b: F.xxhash64(a, b)), chosen)

    def chosen(runs: Column) -> Column:
        def run(i: Column, k: int) -> Column:
            return F.get(runs, i + k)

        def smallest_at_an_edge(i: Column) -> Column:
            edges = F.least(run(i, 0), run(i, inner - 1))
            return edges <= F.least(*[run(i, k) for k in range(1, inner - 1)])

        starts = F.filter(F.sequence(F.lit(0), F.size(runs) - K), smallest_at_an_edge)
        # The inner runs overlap, so their hashes name the K words.
        return F.transform(starts, lambda i: placed(F.xxhash64(*[run(i, k) for k in range(inner)]), i))

    def placed(value: Column, at: Column) -> Column:
        return F.shiftleft(value, 32).bitwiseOR(at.cast("long"))

    return let(
        hashes,
        lambda h: F.when(F.size(h) == 0, F.array().cast("array<bigint>"))
        .when(F.size(h) < K, F.array(placed(F.xxhash64(h), F.lit(0))))
        .otherwise(long_enough(h)),
    )


def anchors(hashes: Column) -> Column:
    """Hashes (unsigned 32 bits) of the anchors in order, repeats included."""
    return F.transform(placed_anchors(hashes), lambda v: F.shiftrightunsigned(v, 32))


def fingerprint(text: Column) -> Column:
    """All anchors with their places."""
    return placed_anchors(word_hashes(text))


def step_set(prints: Column) -> Column:
    """The distinct steps of a fingerprint: an anchor, the next one, and how far off it is; as INT to halve what is moved."""

    def step(here: Column, after: Column) -> Column:
        # Places are the low halves: their difference is the distance, whatever stands before.
        gap = after.bitwiseAND(LOW) - here.bitwiseAND(LOW)
        return F.shiftright(F.xxhash64(F.shiftrightunsigned(here, 32), F.shiftrightunsigned(after, 32), gap), 32).cast("int")

    def steps(anchors: Column) -> Column:
        alone = F.transform(anchors, lambda v: F.shiftright(v, 32).cast("int"))
        pairs = F.zip_with(F.slice(anchors, 1, F.greatest(F.size(anchors) - 1, F.lit(0))), F.slice(anchors, 2, F.size(anchors)), step)
        return F.when(F.size(anchors) < 2, alone).otherwise(F.array_distinct(pairs))

    return let(prints, steps)


def as_text(prints: Column) -> Column:
    return F.lower(F.array_join(F.transform(prints, lambda v: F.lpad(F.hex(v), 16, "0")), ""))


def likeness(a: Column, b: Column) -> Column:
    """Jaccard index of two sets of hashes; 1 for two empty ones."""
    index = let(F.size(F.array_intersect(a, b)), lambda both: both / (F.size(a) + F.size(b) - both))
    return F.when((F.size(a) == 0) & (F.size(b) == 0), 1.0).otherwise(index)


def fingerprints(docs: DataFrame) -> DataFrame:
    """doc_id, n_chars, prints (array of long, all anchors with places); narrow, no shuffle."""
    text = text_or_empty()
    return docs.select(F.col("doc_id").cast("long"), F.length(text).cast("long").alias("n_chars"), fingerprint(text).alias("prints"))


def edited_fingerprints(docs: DataFrame) -> DataFrame:
    """Each document against its edited text and against the next document.

    doc_id, n_chars, edited_sha256, fingerprint, edited_fingerprint, near_edited, near_next.
    """
    text = text_or_empty()
    row = [F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("id"), F.xxhash64(text).alias("th")]
    texts = docs.select(*row, text.alias("text"))
    ids = docs.select(*row, F.col("doc_id").cast("long"), F.length(text).cast("long").alias("n"))
    ids = durable(ids.groupBy("id", "th").agg(F.first("doc_id").alias("doc_id"), F.first("n").alias("n"), F.count(F.lit(1)).alias("rows")), "ids")
    order, count = ranked(ids, "id", "th")
    order = durable(order, "order")
    # Who takes the start of a document: the one before it, once, and itself as often as rows repeat it.
    before = order.select(
        ((F.col("pos") + 1) % max(count, 1)).alias("pos"), F.col("id").alias("to_id"), F.col("th").alias("to_th"),
        F.floor(F.col("n") / 4).alias("m"),
    )
    itself = F.struct(F.col("id").alias("to_id"), F.col("th").alias("to_th"), F.floor(F.col("n") / 4).alias("m"), (F.col("rows") - 1).alias("times"))
    first = F.struct("to_id", "to_th", "m", F.lit(1).cast("long").alias("times"))
    takers = F.when(F.col("rows") > 1, F.array(first, itself)).otherwise(F.array(first))
    wanted = order.select("id", "th", "doc_id", "pos", "n", "rows").join(before, "pos")
    wanted = durable(wanted.select("id", "th", "doc_id", takers.alias("takers")), "wanted")
    # Texts are dealt out by (id, th) once: what is lent comes to where its taker's text lies already.
    moved = texts.join(wanted, ["id", "th"]).dropDuplicates(["id", "th"])
    lent = moved.select(step_set(fingerprint(F.col("text"))).alias("next_set"), "text", F.explode("takers").alias("to")).select(
        F.col("to.to_id").alias("id"), F.col("to.to_th").alias("th"), F.substring("text", 1, F.col("to.m").cast("int")).alias("lent"),
        "next_set", "to.times",
    )
    left = F.length("text") - F.floor(F.length("text") / 4)
    both = moved.select("id", "th", "doc_id", "text").join(lent, ["id", "th"])
    edited = both.select("doc_id", "text", F.concat(F.substring("text", 1, left.cast("int")), "lent").alias("edited"), "next_set", "times")
    prints = edited.select(
        "doc_id", F.length("text").cast("long").alias("n_chars"), F.sha2("edited", 256).alias("edited_sha256"),
        fingerprint(F.col("text")).alias("prints"), fingerprint(F.col("edited")).alias("edited_prints"), "next_set", "times",
    )
    sets = prints.withColumns({"own_set": step_set(F.col("prints")), "edited_set": step_set(F.col("edited_prints"))})
    found = sets.select(
        "doc_id", "n_chars", "edited_sha256", as_text(F.col("prints")).alias("fingerprint"),
        as_text(F.col("edited_prints")).alias("edited_fingerprint"),
        likeness(F.col("own_set"), F.col("edited_set")).alias("near_edited"),
        likeness(F.col("own_set"), F.col("next_set")).alias("near_next"), "times",
    )
    return found.withColumn("times", F.explode(F.sequence(F.lit(1).cast("long"), "times"))).drop("times")
