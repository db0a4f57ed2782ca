"""Mixing sources to target weights by pivotal dependent rounding.

Every source gets a target of words by weight, at most twice its size; its
documents then share one fractional number of copies.  The whole part is taken
as it is.  The fraction is rounded in pairs: two undecided documents exchange
probability mass, measured in words, until one of them is decided, in the
direction that keeps both expectations.  Each exchange keeps the words of the
pair, so a source misses its target by less than one document.

Documents are dealt to cells by a hash of doc_id; a cell leaves one undecided
document per source, and the undecided ones of many cells meet in a tree of
rounds until each source has one, which a last draw decides.

Defined cases: a null text has size 0 and is never taken; a null source is a
source, last in order; repeated rows are documents of their own; an empty table
gives no rows; other columns are passed over.  Draws depend on the seed and the
rows alone, so reruns agree whatever the partitioning.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from lockgraph.functions.durable import durable
from lockgraph.functions.ranking import ranked
from lockgraph.llm.common import text_or_empty

WEIGHTS, SHARE, MOST_COPIES, SEED = (5.0, 2.0, 1.0), 1.5, 2.0, 42
#: Documents of a cell on average, and cells that meet in one of the next round.
CELL_DOCS, FAN_IN = 20_000, 64


def word_count(column: str = "text") -> Column:
    """Number of runs of anything but ASCII white space."""
    squeezed = F.trim(F.regexp_replace(text_or_empty(column), r"[\x20\x09-\x0D]+", " "))
    spaces = F.length(squeezed) - F.length(F.replace(squeezed, F.lit(" ")))
    return F.when(squeezed == "", 0).otherwise(spaces + 1).cast("long")


def targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE) -> DataFrame:
    """source, source_size, target: weights repeat over the sources in order, nulls last.

    A level per unit of weight is raised until the targets add up; sources that
    reach their limit stop there.  Each round needs three sums on the driver.
    """
    totals = sizes.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = [F.col("source").isNull(), F.col("source")]
    by_source, _ = ranked(totals, *order)
    repeating = F.element_at(F.array(*map(F.lit, weights)), (F.col("pos") % len(weights) + 1).cast("int"))
    limit = F.col("source_size") * F.lit(MOST_COPIES)
    by_source = durable(by_source.select("source", "source_size", repeating.alias("weight"), limit.alias("most")), "mix")
    total = by_source.agg(F.sum("source_size")).first()[0] or 0
    level, full = 0.0, -1
    while True:
        at_most = F.col("weight") * F.lit(level) >= F.col("most")
        row = by_source.agg(
            F.sum(F.when(at_most, F.col("most")).otherwise(0.0)).alias("used"),
            F.sum(F.when(~at_most, F.col("weight"))).alias("free"),
            F.count(F.when(at_most, 1)).alias("full"),
        ).first()
        if row["full"] == full or not row["free"]:
            break
        full, level = row["full"], (share * total - (row["used"] or 0.0)) / row["free"]
    target = F.when(at_most, F.col("most")).otherwise(F.col("weight") * F.lit(level))
    return by_source.select("source", "source_size", target.alias("target"))


def _round_group(docs: list[tuple], draw) -> tuple[list[tuple], tuple | None]:
    """Pair the undecided (key..., size, p) in order; return the decided and the one left.

    ``p`` is the second last item, ``size`` the last.
    """
    decided, held = [], None
    for doc in docs:
        if held is None:
            held = doc
            continue
        (*a, pa, wa), (*b, pb, wb) = held, doc
        ma, mb = pa * wa, pb * wb
        up, down = min(wa - ma, mb), min(wb - mb, ma)  # words that a, or b, can take over
        if draw() * (up + down) < down:  # a gains with the chance that keeps the means
            ma, mb = (wa, mb - up) if up == wa - ma else (ma + up, 0.0)
        else:
            ma, mb = (ma - down, wb) if down == wb - mb else (0.0, mb + down)
        a_done, b_done = ma in (0.0, wa), mb in (0.0, wb)
        left = []
        for key, m, w, done in ((a, ma, wa, a_done), (b, mb, wb, b_done)):
            (decided if done else left).append((*key, m / w, w))
        held = left[0] if left else None
    return decided, held


def round_fractions(docs: DataFrame, cells: int, seed: int = SEED) -> DataFrame:
    """Decide each row of (row columns..., cell, source, size, p): adds extra (0 or 1).

    ``docs`` needs doc_id, source, size > 0, p in (0, 1) and cell; sources of a
    cell are worked off in order, in memory for one source of one cell.
    """
    spark = docs.sparkSession
    # float() keeps integers apart from the exact 0 and w that mark a decision
    schema = "doc_id long, source string, size long, p double, cell long, decided boolean"

    def solve(level: int):
        def run(batches):
            import random
            from itertools import groupby

            import pyarrow as pa

            names = ["doc_id", "source", "size", "p", "cell"]
            types = [pa.int64(), pa.string(), pa.int64(), pa.float64(), pa.int64(), pa.bool_()]

            def rows():
                for batch in batches:
                    yield from zip(*(batch.column(n).to_pylist() for n in names), strict=True)

            out: list[tuple] = []
            for (cell, source), group in groupby(rows(), key=lambda r: (r[4], r[1])):
                draw = random.Random(f"{seed}|{level}|{cell}|{source}").random
                decided, held = _round_group([(r[0], r[3], float(r[2])) for r in group], draw)
                out += [(k, source, int(w), p, cell, True) for k, p, w in decided]
                if held is not None:
                    out.append((held[0], source, int(held[2]), held[1], cell, False))
                if len(out) > 10_000:
                    yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], [*names, "decided"])
                    out = []
            if out:
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*out), types)], [*names, "decided"])

        return run

    done, left, level = [], docs.select("doc_id", "source", "size", "p", F.col("cell").cast("long")), 0
    while True:
        n = max(1, min(cells, int(spark.conf.get("spark.sql.shuffle.partitions"))))
        ordered = left.repartition(n, "cell").sortWithinPartitions("cell", "source", "doc_id", "size", "p")
        step = durable(ordered.mapInArrow(solve(level), schema), f"mix_round{level}")
        done.append(step.filter("decided"))
        if cells <= 1:
            break
        cells, level = math.ceil(cells / FAN_IN), level + 1
        left = step.filter("not decided").withColumn("cell", F.floor(F.col("cell") / FAN_IN))
    # One undecided document per source: its own chance decides.
    last = step.filter("not decided")
    chance = F.pmod(F.xxhash64(F.lit(seed), "doc_id", "source"), F.lit(1 << 30)) / F.lit(float(1 << 30))
    done.append(last.withColumn("p", (chance < F.col("p")).cast("double")))
    out = done[0]
    for d in done[1:]:
        out = out.unionByName(d)
    return out.select("doc_id", "source", "size", F.col("p").cast("long").alias("extra"))


def mix(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, seed: int = SEED) -> DataFrame:
    """doc_id, source, size, source_size, target, copies, taken for every document."""
    spark = docs.sparkSession
    sizes = durable(docs.select(F.col("doc_id").cast("long"), F.col("source").cast("string"), word_count().alias("size")), "mix_sizes")
    by_source = durable(targets(sizes, weights, share), "mix_targets")
    rate = F.col("target") / F.col("source_size")
    # Plain rows on both sides: a source with a third of them is split by AQE where the targets are not broadcast.
    joined = sizes.join(by_source, sizes["source"].eqNullSafe(by_source["source"])).select(
        sizes["doc_id"], sizes["source"], "size", "source_size", "target",
        F.when(F.col("size") > 0, F.floor(rate)).otherwise(0).cast("long").alias("base"),
        F.when(F.col("size") > 0, rate - F.floor(rate)).otherwise(0.0).alias("p"),
    )
    joined = durable(joined, "mix_rates")
    rows = joined.count()
    if not rows:
        return spark.createDataFrame([], "doc_id long, source string, size long, source_size long, target double, copies long, taken long")
    cells = math.ceil(rows / CELL_DOCS)
    undecided = joined.filter("p > 0").withColumn("cell", F.pmod(F.xxhash64(F.lit(seed), "doc_id"), F.lit(cells)))
    extra = round_fractions(undecided, cells, seed)
    rates = by_source.withColumnRenamed("source", "of")
    rounded = extra.join(rates, extra["source"].eqNullSafe(rates["of"])).select(
        "doc_id", "source", "size", "source_size", "target",
        (F.floor(F.col("target") / F.col("source_size")).cast("long") + F.col("extra")).alias("copies"),
    )
    whole = joined.filter("p = 0").select("doc_id", "source", "size", "source_size", "target", F.col("base").alias("copies"))
    return rounded.unionByName(whole).withColumn("taken", F.col("size") * F.col("copies"))


def repeat_by_copies(docs: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = SHARE, seed: int = SEED) -> DataFrame:
    """``docs`` as the mix takes them: each row as often as its copies; columns as given.

    Empty texts have no words to take and go.  Rows are told apart by doc_id,
    source and size; rows that agree in all three share their copies in turn.
    """
    columns = docs.columns
    key = [
        F.coalesce(F.col("doc_id").cast("long"), F.lit(-(1 << 63))).alias("__id"),
        F.coalesce(F.concat(F.lit("="), F.col("source").cast("string")), F.lit("")).alias("__source"),
    ]
    # Rows that cannot be told apart pool their copies: their lists are as long as the rows that repeat.
    mixed = mix(docs, weights, share, seed).filter("copies > 0")
    pooled = mixed.groupBy(*key, F.col("size").alias("__size")).agg(F.sum("copies").alias("__copies"))
    keyed = docs.select(F.struct(*columns).alias("row"), *key, word_count().alias("__size"))
    joined = keyed.join(pooled, ["__id", "__source", "__size"])
    same = Window.partitionBy("__id", "__source", "__size").orderBy(F.lit(0))
    total = F.count(F.lit(1)).over(Window.partitionBy("__id", "__source", "__size"))
    nth = F.row_number().over(same) - 1
    own = F.floor(F.col("__copies") / F.col("__rows")) + (F.col("__nth") < F.col("__copies") % F.col("__rows")).cast("long")
    numbered = joined.withColumns({"__rows": total, "__nth": nth}).withColumn("__own", own).filter("__own > 0")
    return numbered.withColumn("__copy", F.explode(F.sequence(F.lit(1), F.col("__own").cast("int")))).select("row.*")
