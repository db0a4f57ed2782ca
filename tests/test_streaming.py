"""Streams give what the batch form gives."""

from pyspark.sql import functions as F

from lockgraph.plans.components import component_labels
from lockgraph.streaming import dynamic as D


def test_stream_components_and_windows(spark, tmp_path):
    edges = spark.createDataFrame([(i % 9, i % 9 + 1 + i // 9 * 10) for i in range(27)], "src long, dst long")
    edges.repartition(3).write.parquet(str(tmp_path / "edges"))
    live = D.LiveComponents(spark)
    D.run_available(D.edge_stream(spark, str(tmp_path / "edges"), edges.schema), live.update)
    assert {tuple(r) for r in live.labels.collect()} == {tuple(r) for r in component_labels(edges).collect()}

    events = spark.range(50).select(F.timestamp_seconds(F.col("id") * 240).alias("ts"), (F.col("id") % 3).alias("user_id"), F.lit("click").alias("event_type"))
    events.write.parquet(str(tmp_path / "events"))
    last = {}  # in complete mode each batch gives the whole table
    stream = D.edge_stream(spark, str(tmp_path / "events"), events.schema)
    D.run_available(D.tumbling_counts(stream), lambda df, _: last.update({"rows": df.collect()}), mode="complete")
    assert sum(r["n"] for r in last["rows"]) == 50
