"""The plans are the ones wanted: pushed filters, pruned columns, no Cartesian products, pruned top lists."""

from adjwalk.operators import graph, swap, transition
from adjwalk.workloads import common
from adjwalk.workloads.relational import scan_parquet


def text(df):
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def test_filter_reaches_the_scan(spark, small):
    plan = text(scan_parquet(spark, small))
    assert "PushedFilters: [IsNotNull(l_shipdate), LessThan(l_shipdate" in plan
    assert "l_extendedprice" not in plan


def test_pairs_need_no_exchange(spark, small):
    plan = text(graph.pairs(common.sentences(spark, small), (1, 2)))
    assert "Exchange" not in plan and "Python" not in plan


def test_top_list_is_pruned_before_the_exchange(spark, small):
    plan = text(swap.top(common.flows(spark, small, (1, 2)), common.seeds(spark, small, 5)))
    assert "WindowGroupLimit" in plan and "CartesianProduct" not in plan and "NestedLoop" not in plan and "Python" not in plan


def test_flow_sums_are_partial(spark, small):
    plan = text(transition.flow(common.edges(spark, small)))
    assert "partial_sum" in plan and "Window" not in plan
