"""Global row numbers without a one-partition window.

Rows are dealt out by range, sorted inside each partition and numbered there;
only one count per partition reaches the driver.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from lockgraph.functions.durable import durable


def offsets_by(counts: dict[int, int]) -> dict[int, int]:
    """Exclusive prefix sums over the keys in ascending order."""
    out, total = {}, 0
    for k in sorted(counts):
        out[k] = total
        total += counts[k]
    return out


def ranked(df: DataFrame, *order: Column | str, name: str = "pos") -> tuple[DataFrame, int]:
    """``df`` with a dense 0-based LONG rank in ``order``, and the number of rows.

    Rows that tie in ``order`` get ranks of their own in no stated order; give a
    total order where that matters.  The driver sees one number per partition.
    """
    spark = df.sparkSession
    n = int(spark.conf.get("spark.sql.shuffle.partitions"))
    mid = F.monotonically_increasing_id()
    local = durable(
        df.repartitionByRange(n, *order).sortWithinPartitions(*order).withColumn("__mid", mid), "ranked"
    )
    shard = F.shiftrightunsigned("__mid", 33)
    counts = {r[0]: r[1] for r in local.groupBy(shard.alias("s")).count().collect()}
    offsets = spark.createDataFrame(list(offsets_by(counts).items()) or [(0, 0)], "__shard long, __offset long")
    out = (
        local.withColumn("__shard", shard)
        .join(F.broadcast(offsets), "__shard")  # one row per partition
        .withColumn(name, F.col("__offset") + F.col("__mid").bitwiseAND((1 << 33) - 1))
        .drop("__shard", "__offset", "__mid")
    )
    return out, sum(counts.values())


#: Rows summed by one task's window.
STRETCH = 1 << 16


def running_sum(placed: DataFrame, column: str, name: str = "before") -> DataFrame:
    """``placed`` (with the ``pos`` of ``ranked``) with the sum of ``column`` over all rows before.

    Sums are taken inside stretches of rows, then over stretches, then over
    stretches of stretches, so no window holds more than ``STRETCH`` rows; the
    driver sees a row per STRETCH * STRETCH rows.
    """
    spark = placed.sparkSession
    sums = placed.groupBy(F.expr(f"pos div {STRETCH}").alias("__near")).agg(F.sum(column).alias("__all")).withColumn("__far", F.expr(f"__near div {STRETCH}"))
    ahead = offsets_by({r[0]: r[1] for r in sums.groupBy("__far").agg(F.sum("__all")).collect()})
    table = spark.createDataFrame(list(ahead.items()) or [(0, 0)], "__far long, __ahead long")
    over_near = Window.partitionBy("__far").orderBy("__near").rowsBetween(Window.unboundedPreceding, -1)
    starts = sums.withColumn("__until", F.coalesce(F.sum("__all").over(over_near), F.lit(0))).join(F.broadcast(table), "__far")
    starts = starts.select("__near", (F.col("__until") + F.col("__ahead")).alias("__start"))
    inside = Window.partitionBy("__near").orderBy("pos").rowsBetween(Window.unboundedPreceding, -1)
    own = placed.withColumn("__near", F.expr(f"pos div {STRETCH}")).withColumn("__within", F.coalesce(F.sum(column).over(inside), F.lit(0)))
    return own.join(starts, "__near").withColumn(name, F.col("__start") + F.col("__within")).drop("__near", "__within", "__start")
