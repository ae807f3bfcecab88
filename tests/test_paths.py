"""Paths are followed however many there are."""

from flowtrace.operators import trace
from flowtrace.operators.network import Network


def test_more_than_ten_thousand_paths(spark):
    facts = spark.range(10_050).selectExpr("concat('S', id) src", "'T' dst", "'c' concept").coalesce(1)
    assert trace.trace_paths(Network(("concept",), facts=facts), "T").where("status = 'kept'").count() == 10_051
