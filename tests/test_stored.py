"""Facts stored by elements of any level give what their leaves give."""

import random
from dataclasses import replace

import pytest
from flowtrace.operators import baselines, network, taxonomy, trace, validate
from flowtrace.operators.network import Network


@pytest.fixture(scope="module")
def mixed(spark):
    rnd = random.Random(4)
    tx = [(d, x, x, len(x) // 2, x[:-2] or None) for d in "pq" for x in ([f"{d}{i}" for i in range(2)] + [f"{d}{i}.{j}" for i in range(2) for j in range(2)] + [f"{d}{i}.{j}.{k}" for i in range(2) for j in range(2) for k in range(2)])]
    names = {d: [x[1] for x in tx if x[0] == d] for d in "pq"}
    rows = {(f"S{rnd.randrange(6)}", f"S{rnd.randrange(6)}", rnd.choice(names["p"]), rnd.choice(names["q"])) for _ in range(60)}
    rows |= {("A", "B", "p0.0", "q0"), ("B", "C", "p0.0.1", "q0.1"), ("A", "D", "p1", "q1.1"), *[("D", "C", f"p1.{j}.{k}", "q1") for j in range(2) for k in range(2)], ("C", "C", "p1", "q1.0"), ("S1", "S2", "zzz", "q0")}
    tx = spark.createDataFrame([(d, x, n, r, None if p in ("p", "q") else p) for d, x, n, r, p in tx], taxonomy.SCHEMA).coalesce(1)
    stored = Network(("p", "q"), tx, stored=spark.createDataFrame(sorted(rows), "src string, dst string, p string, q string").coalesce(1))
    return stored, replace(stored, facts=stored.combos().cache(), stored=None)


def same(a, b, *cols):
    got, want = (sorted(tuple(r) for r in x.select(*cols).collect()) for x in (a, b))
    assert got == want and want


def test_counts(mixed):
    same(network.edge_counts(mixed[0]), network.edge_counts(mixed[1]), "src", "dst", "n_combos", "n_concepts")


def test_traces(mixed):
    for way in ("up", "down"):
        got, want = (trace.trace(n, ["C", "S1"], way) for n in mixed)
        same(got.states, want.states, "target", "system_id", "p", "q", "hop")
        same(got.nodes(), want.nodes(), "target", "system_id", "n_combos", "is_creator", "is_terminal")
        same(got.edges(), want.edges(), "target", "src", "dst", "n_combos")
    same(*[baselines.trace_concept_only(n, ["C"]).states for n in mixed], "target", "system_id", "p")
    same(*[baselines.reach(n, ["C"]) for n in mixed], "target", "system_id")


def test_failing_systems(mixed):
    same(validate.failing(mixed[0]), validate.validate(mixed[1]).where("status = 'fail'"), "system_id")
    same(baselines.validate_marginal(mixed[0]), baselines.validate_marginal(mixed[1]), "system_id", "status")
    assert "D" in {r[0] for r in mixed[0].nodes().join(validate.failing(mixed[0]), "system_id", "left_semi").collect()}


def test_mixed_traces_are_not_lowered_first(mixed, monkeypatch):
    monkeypatch.setattr(Network, "combos", lambda self: pytest.fail("all facts were lowered"))
    assert trace.trace(mixed[0], ["C"]).states.count() and network.edge_counts(mixed[0]).count() and validate.failing(mixed[0]).count()
