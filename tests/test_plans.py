"""Physical plans: pruning, pushdown and join strategies."""

from __future__ import annotations

from ctxrank.plans import baselines as B
from ctxrank.plans import workloads as W
from ctxrank.sources.tables import table


def plan(df) -> str:
    return df._jdf.queryExecution().executedPlan().toString()


def test_filters_and_columns_reach_the_scan(spark, small):
    text = plan(table(spark, small, "lineitem").where("l_quantity < 10").select("l_orderkey"))
    assert "PushedFilters: [IsNotNull(l_quantity), LessThan(l_quantity,10.0)]" in text and "l_comment" not in text and "l_tax" not in text


def test_exact_methods_broadcast_the_context_and_cut_per_query(spark, small):
    w = W.workload(spark, small, "dense", c=8, n=2)
    text = plan(B.accumulate_topk(w.postings, w.q, w.u, 5))
    assert "BroadcastHashJoin" in text and "WindowGroupLimit" in text and "CartesianProduct" not in text and "Python" not in text
