"""Sketched reach on chains longer than any fixed number of rounds."""

from flowtrace.operators.network import Network
from flowtrace.operators.trace import sketched_reach


def test_sketched_reach_follows_long_chains(spark):
    facts = spark.createDataFrame([(f"n{i:02}", f"n{i + 1:02}", "c") for i in range(70)], "src string, dst string, concept string").coalesce(1)
    got = {r.system_id: r.value for r in sketched_reach(Network(("concept",), facts=facts)).collect()}
    assert got == {f"n{i:02}": 70 - i for i in range(70)}
