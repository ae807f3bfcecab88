"""Worked examples with answers found by hand."""

import pytest

from flowtrace.operators import baselines, discover, ingest, network, reports, slices, taxonomy, trace, triples, validate, views
from flowtrace.operators.filters import Filter, keep_edges
from flowtrace.operators.network import Network
from flowtrace.operators.triples import T, Template

DIMS = ("concept", "business", "product")


def elements(spark, *rows):
    return spark.createDataFrame([(d, e, e, r, p) for d, e, r, p in rows], taxonomy.SCHEMA)


def base(spark):
    return elements(
        spark, ("product", "P0", 1, None), ("product", "p", 2, "P0"), ("product", "q", 2, "P0"), ("product", "p1", 3, "p"), ("product", "p2", 3, "p"),
        ("concept", "c0", 1, None), ("concept", "c_a", 2, "c0"), ("concept", "c_b", 2, "c0"), ("concept", "c_c", 2, "c0"), ("business", "B0", 1, None), ("business", "b", 2, "B0"), ("business", "b_x", 2, "B0"),
    )


def rows(df, *cols):
    return sorted(tuple(r[c] for c in cols) for r in df.collect())


def carried(spark, edges, tx=None):
    """Facts from (src, dst, product), one concept and business; products lowered to leaves if a taxonomy is given."""
    facts = spark.createDataFrame([(s, d, "c_a", "b", p) for s, d, p in edges], "src string, dst string, concept string, business string, product string")
    return Network(DIMS, tx, facts=trace.lowered(facts, tx, ["product"]).select("src", "dst", *DIMS) if tx is not None else facts)


def test_taxonomy(spark):
    tx = base(spark)
    assert rows(taxonomy.leaves(tx, "P0"), "leaf_id") == [("p1",), ("p2",), ("q",)]
    assert rows(taxonomy.closure(tx).where("element_id = 'p1'"), "ancestor_id", "distance") == [("P0", 2), ("p", 1), ("p1", 0)]
    assert taxonomy.lint(tx).isEmpty()
    broken = tx.unionByName(elements(spark, ("product", "p1", 3, "q"), ("product", "z", 3, "nowhere"))).where("element_id <> 'q'").unionByName(elements(spark, ("product", "q", 4, "P0")))
    assert {r[0] for r in rows(taxonomy.lint(broken), "problem")} >= {"two_parents", "orphan", "rank_gap"}
    number = {r["element_id"]: (r["lo"], r["hi"]) for r in taxonomy.intervals(tx).where("dim = 'product'").collect()}
    assert number["P0"][0] < number["p1"][0] <= number["p"][1] <= number["P0"][1] and not number["p"][0] <= number["q"][0] <= number["p"][1]


def grouped(spark, sets, concepts=(("c_a", "read"), ("c0", "modify")), tx=None):
    docs = spark.createDataFrame([("g", [{"element_id": e, "treatment": t} for e, t in concepts], sets)], "group_id string, concepts array<struct<element_id:string,treatment:string>>, sets array<map<string,array<string>>>")
    flows = spark.createDataFrame([("f", "K", "L")], "flow_id string, src string, dst string")
    return Network(DIMS, tx if tx is not None else base(spark), flows=flows, flow_groups=spark.createDataFrame([("f", "g")], "flow_id string, group_id string"), **network.from_nested(docs))


def test_group_expansion_and_runtime_extension(spark):
    net = grouped(spark, [{"business": ["b"], "product": ["p"]}, {"business": ["b_x"], "product": ["q"]}], (("c_a", "read"), ("c0", "persist")))
    assert net.combos().count() == 9
    assert rows(network.unknown_treatments(net), "treatment") == [("persist",)]
    deeper = net.with_taxonomy(taxonomy.extend(net.elements, elements(spark, ("product", "q1", 3, "q"), ("product", "q2", 3, "q"))))
    assert deeper.combos().count() == 12
    again = network.refreshed(net, deeper.elements, ["q1", "q2"])
    assert rows(again, "src", "dst", *DIMS) == rows(deeper.combos(), "src", "dst", *DIMS)


def test_missing_boundary(spark):
    net = grouped(spark, [{"business": ["b"]}], (("c_a", "read"),))
    assert network.expand(net, "all").count() == 3
    assert rows(network.expand(net, "none"), "product") == [("∅:product",)]


FIG = [("Y", "Z", "p"), ("W", "Y", "p"), ("X", "Y", "q"), ("U", "W", "p1"), ("S", "W", "p2"), ("V", "W", "q"), ("T", "X", "p")]


def test_trace(spark):
    net = carried(spark, FIG, base(spark))
    r = trace.trace(net, ["Z"])
    nodes = {x["system_id"]: x for x in r.nodes().collect()}
    assert {k: v["hop"] for k, v in nodes.items()} == {"Z": 0, "Y": 1, "W": 2, "U": 3, "S": 3}
    assert rows(r.states.where("system_id in ('U', 'S')"), "system_id", "product") == [("S", "p2"), ("U", "p1")]
    assert {k for k, v in nodes.items() if v["is_terminal"]} == {"U", "S"}
    paths = trace.trace_paths(net, "Z").where("status = 'kept'")
    assert {p.split(">")[-1] for (p,) in rows(paths, "path")} == set(nodes)
    assert baselines.reach(net, ["Z"]).count() == baselines.trace_concept_only(net, ["Z"]).nodes().count() == 8
    flat = carried(spark, FIG)
    assert rows(baselines.trace_flat(flat, ["Z"]).nodes(), "system_id") == [("W",), ("Y",), ("Z",)]
    laminar = trace.trace_laminar(flat, base(spark), ["Z"])
    assert rows(trace.lowered(laminar, base(spark), DIMS), "system_id", "product") == rows(r.states, "system_id", "product")
    down = trace.trace(net, ["U"], "down")
    assert {x[0] for x in rows(down.states, "system_id")} == {"U", "W", "Y", "Z"}
    assert rows(r.witness(), "system_id", "via") == [("S", "W"), ("U", "W"), ("W", "Y"), ("Y", "Z")]


def test_loops(spark):
    net = carried(spark, [("A", "A", "p1"), ("A", "B", "p1"), ("B", "C", "p1"), ("C", "B", "p1"), ("B", "T", "p1")])
    r = trace.trace(net, ["T"])
    assert {x[0] for x in rows(r.states, "system_id")} == {"T", "B", "A", "C"}
    paths = trace.trace_paths(net, "T")
    assert paths.where("status = 'loop'").count() == 2
    assert ("T>B>A>A",) in rows(paths.where("status = 'kept'"), "path")
    assert r.edges().count() == 5 and trace.path_edges(paths).count() == 4
    assert rows(r.nodes().where("is_creator"), "system_id") == [("A",)]
    with pytest.raises(ValueError):
        trace.trace_paths(net, "T", max_paths=0)


def test_carried_intersection(spark):
    net = carried(spark, [("A", "B", "x"), ("B", "C", "x"), ("B", "C", "y"), ("C", "D", "y")])
    assert {x[0] for x in rows(trace.trace(net, ["D"]).states, "system_id")} == {"D", "C", "B"}
    assert {x[1] for x in rows(baselines.trace_pairwise(net, ["D"]), "target", "system_id")} == {"A", "B", "C", "D"}


def test_validation(spark):
    edges = [("G1", "G1", "p1"), ("G2", "G2", "p2"), ("G1", "W", "p1"), ("W", "H", "p"), ("G1", "X", "p1"), ("G2", "X", "p2"), ("X", "H", "p")]
    net = carried(spark, edges, base(spark))
    status = {r["system_id"]: r for r in validate.validate(net).collect()}
    assert {k: v["status"] for k, v in status.items()} == {"W": "fail", "X": "pass", "G1": "pass", "G2": "pass", "H": "pass"}
    assert status["W"]["n_unexplained"] == 1
    assert {r[0] for r in rows(baselines.validate_flat(carried(spark, edges)).where("status = 'fail'"), "system_id")} == {"W", "X"}
    assert rows(validate.repair_hints(net), "system_id", "other_sender") == [("W", "G2"), ("W", "X")]
    facts = spark.createDataFrame([("M", "N", "c_a", "b", "p1"), ("M", "N", "c_b", "b", "p2"), ("N", "O", "c_a", "b", "p2")], "src string, dst string, concept string, business string, product string")
    cross = Network(DIMS, facts=facts)
    assert rows(validate.unexplained(cross, ["N"]), *DIMS) == [("c_a", "b", "p2")]
    assert rows(baselines.validate_marginal(cross).where("system_id = 'N'"), "status") == [("pass",)]


@pytest.mark.parametrize(("mode", "granularity", "kept"), [("any", "element", {"e_p", "e_P0", "e_p1", "e_both"}), ("exact", "element", {"e_p", "e_P0"}), ("any", "coverage", {"e_p", "e_P0", "e_p1", "e_both"}), ("exact", "coverage", {"e_p", "e_P0", "e_both"})])
def test_filter_modes(spark, mode, granularity, kept):
    carries = {"e_p": ["p"], "e_P0": ["P0"], "e_p1": ["p1"], "e_both": ["p1", "p2"], "e_q": ["q"]}
    facts = spark.createDataFrame([(e, "H", "c_a", "b", x) for e, xs in carries.items() for x in xs], "src string, dst string, concept string, business string, product string")
    out = keep_edges(facts, base(spark), Filter({"product": ["p"]}, mode, granularity), DIMS)
    assert {r[0] for r in rows(out, "src")} == kept


def test_filter_correlation(spark):
    facts = spark.createDataFrame([("K", "L", "c_a", "b_x", "p1"), ("K", "L", "c_b", "b", "p1")], "src string, dst string, concept string, business string, product string")
    f = {"concept": ["c_a"], "business": ["b"]}
    assert keep_edges(facts, base(spark), Filter(f), DIMS).isEmpty()
    assert keep_edges(facts, base(spark), Filter(f, correlation="edge"), DIMS).count() == 1


def test_views(spark):
    net = carried(spark, [(f"a{i}", "h", "p1") for i in range(1, 8)] + [("h", "i", "p1"), ("a1", "a1", "p1")])
    v = views.whole(net)
    assert (v.nodes.count(), v.edges.count()) == (9, 9)  # seven to the hub, one from it, and the loop
    assert rows(v.nodes.where("creates"), "system_id") == [("a1",)]
    assert views.around(net, ["h"], "up").nodes.count() == 8
    assert views.around(net, ["h"], "both").nodes.count() == 9
    with pytest.raises(ValueError):
        views.to_graph_json(v, limit=3)


def test_observations(spark):
    s = spark.createDataFrame([("m1", "s1", "s2", 1), ("m1", "s2", "s3", 2), ("m2", "s1", "s3", 1)], "material string, source string, destination string, seq int").selectExpr("concat(material, '/', seq) slice_id", "material", "seq", "source", "destination", "false unchanged")
    assert rows(slices.unique_counts(s), "n_slices", "n_mentions", "n_materials", "n_steps") == [(3, 6, 2, 3)]
    assert rows(baselines.naive_counts(s), "material_mentions", "step_mentions") == [(3, 6)]
    from pyspark.sql import functions as F

    assert rows(slices.impacted(s, F.col("source") == "s2"), "material", "from_seq", "n_after") == [("m1", 2, 1)]


def test_ingestion(spark):
    src = spark.createDataFrame([("1", " Alpha ", "DB", "2;3"), ("2", "Beta", "app", ""), ("3", "Gamma", "APP", None)], "id string, name string, kind string, feeds string")
    t = Template("sys:{id}", [("name", "name", [T.trim], ""), ("type", "kind", [T.mapped({"DB": "database", "app": "application"})], ""), ("feeds", "feeds", [T.split(";")], "sys:")])
    tr = triples.ingest(src, [t])
    assert tr.count() == 8
    assert rows(tr.where("p = 'type'"), "s", "o") == [("sys:1", "database"), ("sys:2", "application"), ("sys:3", "application")]
    assert rows(triples.path(tr, "feeds", "sys:1"), "o") == [("sys:2",), ("sys:3",)]


def test_discovery(spark):
    pair = lambda *p: spark.createDataFrame(list(p), "src string, dst string")
    assert rows(discover.reconcile(pair(("A", "B"), ("B", "C")), pair(("A", "B"), ("A", "C"))), "src", "dst", "status") == [("A", "B", "confirmed"), ("A", "C", "new"), ("B", "C", "stale")]


def test_retirement(spark):
    net = carried(spark, [("A", "A", "x"), ("B", "B", "x"), ("A", "C", "x"), ("B", "C", "x"), ("A", "D", "x"), ("C", "E", "x")])
    assert rows(trace.retirement_impact(net, "A"), "system_id", "n_lost_combos", "n_still_fed_combos", "fully_lost") == [("C", 0, 1, False), ("D", 1, 0, True), ("E", 0, 1, False)]


def test_closure_does_not_rest_on_ranks(spark):
    tx = elements(spark, ("d", "a", 1, None), ("d", "b", 1, "a"), ("d", "c", 1, "b"), ("d", "e", 1, "c"))
    assert rows(taxonomy.closure(tx).where("element_id = 'e'"), "ancestor_id", "distance") == [("a", 3), ("b", 2), ("c", 1), ("e", 0)]
    ring = elements(spark, ("d", "a", 1, "b"), ("d", "b", 1, "a"), ("d", "c", 2, "a"))
    assert rows(taxonomy.lint(ring).where("problem = 'cycle'"), "element_id") == [("a",), ("b",)]
    assert rows(taxonomy.closure(ring).where("element_id = 'c'"), "ancestor_id", "distance") == [("a", 1), ("b", 2), ("c", 0)]


def test_move_and_rename(spark):
    tx = base(spark)
    moved = taxonomy.rename(taxonomy.move(tx, "p", "q"), {"q": "Q"})
    assert rows(moved.where("dim = 'product'"), "element_id", "name", "rank", "parent_id") == [("P0", "P0", 1, None), ("p", "p", 3, "q"), ("p1", "p1", 4, "p"), ("p2", "p2", 4, "p"), ("q", "Q", 2, "P0")]
    assert taxonomy.lint(moved).isEmpty()
    with pytest.raises(ValueError):
        taxonomy.move(tx, "p", "p1")


def test_triples_keep_nulls_and_any_character(spark):
    facts = spark.createDataFrame([("A", "B", "a~b", "c", None), ("A", "B", "a", "b~c", None), ("A", "B", "c", None, "c"), ("A", "B", "c", "c", None)], "src string, dst string, concept string, business string, product string")
    back = triples.to_network(triples.from_network(Network(DIMS, facts=facts)), DIMS).combos()
    assert sorted(map(str, back.collect())) == sorted(map(str, facts.collect()))


def test_displayed_flows_count_alone(spark):
    facts = spark.createDataFrame([("A", "A", "x"), ("A", "B", "x"), ("A", "C", "y"), ("B", "C", "x")], "src string, dst string, concept string")
    net = Network(("concept",), facts=facts)
    shown = spark.createDataFrame([("A", "B"), ("B", "C")], "src string, dst string")
    assert rows(validate.validate(net, flows=shown), "system_id", "n_sent", "n_unexplained") == [("A", 1, 1), ("B", 1, 0), ("C", 0, 0)]


def test_coverage_leaves_unnamed_dimensions_free(spark):
    facts = spark.createDataFrame([("A", "B", "c_a", None), ("A", "C", "c_a", "q"), ("A", "D", "c_a", "p")], "src string, dst string, concept string, product string")
    for mode, want in (("any", ["B", "D"]), ("exact", ["B", "D"])):
        f = Filter({"product": ["p"]}, mode, "coverage")
        assert [r[0] for r in rows(keep_edges(facts, base(spark), f, ("concept", "product")), "dst")] == want


def test_flow_records_are_read_as_a_network(spark):
    cells = [("A ", "B", "c_a; c_b;c_a", "b", "", "read"), ("A", "B", "c_b;c_a", "b", None, "read"), ("A", "C", "c_c", "b;b_x", "p", None), (None, "C", "c_a", "b", "p", None), ("A", "D", " ; ", "b", "p", None)]
    made = ingest.flows(spark.createDataFrame(cells, "f string, t string, c string, b string, p string, how string"), "f", "t", "c", {"business": "b", "product": "p"}, "how")
    assert [made[x].count() for x in ("flows", "flow_groups", "group_concepts", "group_sets")] == [2, 2, 3, 4]
    net = Network(DIMS, base(spark), ingest.systems(spark.createDataFrame([(" A", "x", "DB"), ("A", "w", None), ("", "y", "DB")], "i string, n string, k string"), "i", "n", "k", types={"db": "database"}), **made)
    assert rows(net.systems, "system_id", "name", "node_type") == [("A", "w", None)]
    assert rows(net.combos().where("dst = 'B'"), "concept", "product") == [(c, p) for c in ("c_a", "c_b") for p in ("p1", "p2", "q")]
    assert rows(ingest.unknown(net), "kind", "id") == [("system", "B"), ("system", "C")]
    assert all(x.isEmpty() for x in ingest.flows(spark.createDataFrame([], "f string, t string, c string, b string"), "f", "t", "c", {"business": "b"}).values())


def test_taxonomy_rows_get_their_ranks_from_parents(spark):
    flat = spark.createDataFrame([("a", None), ("b ", "a"), ("c", "b"), ("x", "elsewhere"), ("r", "s"), ("s", "r"), (None, "a")], "id string, up string")
    read = ingest.taxonomy(flat, "d", element_id="id", parent_id="up")
    assert rows(read, "element_id", "rank") == [("a", 1), ("b", 2), ("c", 3), ("r", 0), ("s", 0), ("x", 1)]


def test_containment_of_items_of_any_length(spark):
    texts = {1: "one two three four five six seven eight nine ten eleven twelve", 2: "xone two three fourx", 3: "zab", 4: "a", 5: "", 6: None, 7: "two  three"}
    wanted = {1: "two three four five six seven eight nine ten eleven", 2: "ne two three f", 3: "two three", 4: "a", 5: "ab", 6: "", 7: None, 8: "three four", 9: "two  three", 10: "two three"}
    docs = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    items = spark.createDataFrame(list(wanted.items()), "item_id long, text string")
    want = sorted((d, i) for d, t in texts.items() for i, w in wanted.items() if t and w and w in t)
    assert rows(discover.from_containment(docs, items), "doc_id", "item_id") == want
    assert discover.from_containment(docs, items.where("false")).isEmpty()


def test_late_events_take_their_place_in_the_stream(spark, tmp_path):
    import datetime

    from flowtrace.streaming import discover as live

    day = datetime.datetime(2024, 1, 1)
    at = lambda minutes: day + datetime.timedelta(minutes=minutes)
    batches = [[(0, "a"), (30, "c")], [(20, "b"), (50, "d")], [(300, "e")], [(21 * 1440, "f"), (40 * 1440, "g")]]
    k = 0
    for i, batch in enumerate(batches):
        made = [(k := k + 1, at(m), 1, kind) for m, kind in batch]
        spark.createDataFrame(made, "event_id long, ts timestamp, user_id long, event_type string").coalesce(1).write.mode("append").parquet(str(tmp_path / f"events/p={i}"))
    raw = spark.readStream.schema("event_id long, ts timestamp, user_id long, event_type string, p int").option("maxFilesPerTrigger", 1).parquet(str(tmp_path / "events"))
    found = live.drained(live.pairs(raw.withWatermark("ts", "1 hour")), "late")
    assert rows(found, "src", "dst") == [("a", "b"), ("b", "c"), ("c", "d"), ("d", "e")]


def test_recursion_without_memory_of_states_walks_cycles_to_its_limit(spark):
    net = carried(spark, [("A", "B", "x"), ("B", "A", "x"), ("B", "T", "x")])
    by = baselines.trace_recursive_sql(net, "T", 6)
    assert rows(by, "system_id", "n_combos") == rows(trace.trace(net, ["T"]).nodes(), "system_id", "n_combos")


def test_cost_of_a_run(spark):
    used = reports.run_cost(spark, lambda: spark.range(1000).selectExpr("id % 7 k").groupBy("k").count().collect())
    assert used["stages"] >= 1 and used["shuffle_bytes"] > 0 and used["spill_bytes"] == 0 and used["seconds"] > 0


def test_trace_stops_at_origins_on_demand(spark):
    net = carried(spark, [("A", "A", "x"), ("A", "B", "x"), ("Z", "A", "x"), ("B", "T", "x")])
    assert {r[0] for r in rows(trace.trace(net, ["T"], stop_at_origin=True).states, "system_id")} == {"T", "B", "A"}
    assert {r[0] for r in rows(trace.trace(net, ["T"]).states, "system_id")} == {"T", "B", "A", "Z"}


def test_fusion_admits_queries_that_share_columns(spark):
    from flowtrace.operators import fusion

    a, b = spark.createDataFrame([("A", "B", 2)], "src string, dst string, hop int"), spark.createDataFrame([("B", "C")], "src string, dst string")
    assert rows(fusion.run([a, b], ["src", "dst"]), "src", "dst") == [("A", "B"), ("B", "C")]
    with pytest.raises(ValueError):
        fusion.run([a, b], ["hop"])
    more = a.unionByName(spark.createDataFrame([("Z", "B", 1), ("A", "A", 2)], "src string, dst string, hop int"))
    assert [tuple(r) for r in fusion.order_for_view(more).collect()] == [("Z", "B", 1), ("A", "A", 2), ("A", "B", 2)]


def test_graph_for_a_front_end(spark):
    import json

    v = views.whole(carried(spark, [("A", "A", "x"), ("A", "B", "x")]))
    g = json.loads(views.to_graph_json(v))
    assert [n["system_id"] for n in g["nodes"]] == ["A", "B"] and [(e["src"], e["dst"]) for e in g["edges"]] == [("A", "A"), ("A", "B")]
    assert '"A" -> "B"' in views.to_dot(v)
