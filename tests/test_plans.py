"""What the planner makes of the building blocks."""

from lockgraph.functions.durable import durable
from lockgraph.functions.ranking import ranked
from lockgraph.sources.graphs import order_part

SF = "/root/testdata/sf0.001"


def plan_of(df):
    return df._jdf.queryExecution().executedPlan().toString()


def test_scan_is_pruned_and_filtered(spark):
    plan = plan_of(order_part(spark, SF, "R", 40))
    assert "PushedFilters: [" in plan and "EqualTo(l_returnflag,R)" in plan and "GreaterThanOrEqual(l_qu" in plan
    assert "struct<l_orderkey:bigint,l_partkey:bigint,l_quantity:double,l_returnflag:string>" in plan


def test_block_filter_reads_its_folder_alone(spark):
    store = durable(spark.range(40).selectExpr("id", "cast(id % 4 AS int) AS block"), "blocks", partition_by=["block"])
    one = store.filter("block = 2")
    assert one.count() == 10 and "PartitionFilters: [isnotnull(block" in plan_of(one)


def test_ranks_are_dense_and_ordered(spark):
    df = spark.range(101).selectExpr("(id * 37) % 101 AS k")
    got, n = ranked(df, "k")
    assert n == 101 and all(r["k"] == r["pos"] for r in got.collect())
    assert ranked(df.limit(0), "k")[1] == 0
