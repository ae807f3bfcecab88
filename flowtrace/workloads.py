"""The registered queries of the engine and, beside each, the same question in SQL for comparison."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from flowtrace.operators import admin, baselines, discover, fusion, ingest, network, reports, slices, taxonomy, trace, triples, validate, views
from flowtrace.operators.filters import Filter, hidden_systems, keep_edges, matching_rows
from flowtrace.operators.filters import apply as filtered
from flowtrace.operators.network import Network
from flowtrace.operators.triples import Match, Pattern, T, Template
from flowtrace.plans import planner
from flowtrace.plans.scratch import Scratch, local_table
from flowtrace.sources import recipes as R
from flowtrace.sources.tables import table
from flowtrace.streaming import discover as live

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

C3 = "concept, business, product"


def add(name: str, run: Query, sql: str | None = None) -> None:
    QUERIES[name] = run
    if sql is not None:
        SQL[name] = sql.replace("facts AS (", "facts AS MATERIALIZED (").replace("f AS (\n  SELECT l.", "f AS MATERIALIZED (\n  SELECT l.")


def saved(net: Network) -> Network:
    """The network with its facts written once, for queries that read them several times."""
    from dataclasses import replace

    if net.facts is None and net.stored is not None:
        return replace(net, stored=Scratch(net.stored.sparkSession).save(net.stored, "stored", release=False))
    facts = net.combos()
    return replace(net, facts=Scratch(facts.sparkSession).save(facts, "facts", release=False))


def longs(df: DataFrame, *names: str) -> DataFrame:
    return df.withColumns({n: F.col(n).cast("long") for n in names})


# --- taxonomies ---------------------------------------------------------------------------------------------------------
E = f"WITH {R.SQL_ELEMENTS}"
add("tax_elements", lambda s, d: longs(R.elements(s, d), "rank"), f"{E} SELECT dim, element_id, name, CAST(rank AS BIGINT) AS rank, parent_id FROM el")
add("tax_closure", lambda s, d: longs(taxonomy.closure(R.elements(s, d)), "distance"), f"{E} SELECT dim, element_id, ancestor_id, CAST(distance AS BIGINT) distance FROM clo")
add("tax_leaves", lambda s, d: taxonomy.leaves(R.elements(s, d)), f"{E} SELECT dim, element_id, leaf_id FROM lf")
add("tax_siblings", lambda s, d: longs(taxonomy.siblings(R.elements(s, d)), "rank"), f"{E} SELECT dim, CAST(rank AS BIGINT) AS rank, parent_id, string_agg(element_id, ',' ORDER BY element_id) members, count(*) n FROM (SELECT DISTINCT * FROM el) GROUP BY dim, rank, parent_id")
add("tax_intervals", lambda s, d: taxonomy.intervals(R.elements(s, d)), f"""{E}, o AS (SELECT e.dim, e.element_id, row_number() OVER (PARTITION BY e.dim ORDER BY coalesce(e.parent_id, e.element_id), CASE WHEN e.parent_id IS NULL THEN '' ELSE e.element_id END) lo FROM (SELECT DISTINCT * FROM el) e)
SELECT o.dim, o.element_id, o.lo, o.lo + n - 1 hi FROM o JOIN (SELECT dim, ancestor_id, count(*) n FROM clo GROUP BY ALL) b ON b.dim = o.dim AND b.ancestor_id = o.element_id""")
_broken = "SELECT * FROM el UNION ALL SELECT 'product', element_id, name, 5, (SELECT min(element_id) FROM el WHERE dim = 'product' AND rank = 1) FROM el WHERE dim = 'product' AND rank = 2 UNION ALL SELECT 'product', 'stray', 'stray', 2, 'nowhere' UNION ALL SELECT 'product', 'ring0', 'ring0', 2, 'ring1' UNION ALL SELECT 'product', 'ring1', 'ring1', 2, 'ring0'"


def _lint(s: SparkSession, d: str) -> DataFrame:
    tx = R.elements(s, d)
    top = tx.where("dim = 'product' and rank = 1").agg(F.min("element_id").alias("t"))
    moved = tx.where("dim = 'product' and rank = 2").join(F.broadcast(top)).select("dim", "element_id", "name", F.lit(5).alias("rank"), F.col("t").alias("parent_id"))
    stray = s.range(1).select(F.lit("product").alias("dim"), F.lit("stray").alias("element_id"), F.lit("stray").alias("name"), F.lit(2).alias("rank"), F.lit("nowhere").alias("parent_id"))
    ring = s.range(2).select(F.lit("product").alias("dim"), F.concat(F.lit("ring"), "id").alias("element_id"), F.concat(F.lit("ring"), "id").alias("name"), F.lit(2).alias("rank"), F.concat(F.lit("ring"), 1 - F.col("id")).alias("parent_id"))
    return taxonomy.lint(tx.unionByName(moved).unionByName(stray).unionByName(ring))


add("tax_lint", _lint, f"""{E.replace("WITH ", "WITH RECURSIVE ", 1)}, x AS ({_broken}), above AS (SELECT dim, element_id a, parent_id b FROM x WHERE parent_id IS NOT NULL
UNION SELECT above.dim, a, x.parent_id FROM above JOIN x ON x.dim = above.dim AND x.element_id = b WHERE x.parent_id IS NOT NULL) SELECT dim, a element_id, 'cycle' problem FROM above WHERE a = b UNION SELECT DISTINCT dim, element_id, 'two_parents' problem FROM x GROUP BY dim, element_id HAVING count(DISTINCT parent_id) > 1
UNION SELECT x.dim, x.element_id, 'rank_gap' FROM x JOIN x p ON p.dim = x.dim AND p.element_id = x.parent_id WHERE x.rank <> p.rank + 1
UNION SELECT x.dim, x.element_id, 'orphan' FROM x WHERE parent_id IS NOT NULL AND NOT EXISTS (SELECT 1 FROM x p WHERE p.dim = x.dim AND p.element_id = x.parent_id)
UNION SELECT x.dim, x.element_id, 'duplicate_name' FROM x WHERE (dim, name) IN (SELECT dim, name FROM x GROUP BY dim, name HAVING count(DISTINCT element_id) > 1)""")


def _deepened(s: SparkSession, d: str) -> DataFrame:
    p = table(s, d, "part")
    finer = p.select(F.lit("concept").alias("dim"), F.concat_ws("|", "p_type", "p_brand", "p_name").alias("element_id"), F.concat_ws("|", "p_type", "p_brand").alias("parent_id")).distinct()
    tx = R.elements(s, d)
    count = lambda t, name: taxonomy.leaves(t).where("dim = 'concept'").groupBy("element_id").agg(F.count(F.lit(1)).alias(name))
    return count(tx, "n_before").join(count(taxonomy.deepen(tx, finer), "n_after"), "element_id")


add("tax_runtime_deepen", _deepened, """SELECT p_type element_id, count(DISTINCT p_brand) n_before, count(DISTINCT p_brand || '|' || p_name) n_after FROM part GROUP BY p_type
UNION ALL SELECT p_type || '|' || p_brand, 1, count(DISTINCT p_name) FROM part GROUP BY p_type, p_brand""")


def _period(s: SparkSession, d: str) -> DataFrame:
    o = table(s, d, "orders").select(F.date_format("o_orderdate", "yyyy").alias("y"), F.date_format("o_orderdate", "yyyy-MM").alias("m")).distinct()
    tx = taxonomy.add_dimension(R.elements(s, d), taxonomy.from_levels(o, "period", ["y", "m"]))
    return taxonomy.leaves(tx).groupBy("dim").agg(F.countDistinct("leaf_id").alias("n_leaves"))


add("tax_add_dimension", _period, f"{E} SELECT dim, count(DISTINCT leaf_id) n_leaves FROM lf GROUP BY dim UNION ALL SELECT 'period', count(DISTINCT strftime(o_orderdate, '%Y-%m')) FROM orders")

_RANKS = "SELECT dim, element_id, name, CAST(rank AS BIGINT) AS rank, parent_id"


def _renamed_and_moved(s: SparkSession, d: str) -> DataFrame:
    """One business region renamed, another with its nations put under it."""
    return longs(taxonomy.rename(taxonomy.move(R.elements(s, d), "ASIA", "EUROPE"), {"EUROPE": "Eurasia"}), "rank")


add("tax_rename_move", _renamed_and_moved, f"""{E} SELECT DISTINCT dim, element_id, CASE WHEN element_id = 'EUROPE' THEN 'Eurasia' ELSE name END AS name,
CAST(rank + CASE WHEN dim = 'business' AND (element_id = 'ASIA' OR parent_id = 'ASIA') THEN 1 ELSE 0 END AS BIGINT) AS rank, CASE WHEN element_id = 'ASIA' THEN 'EUROPE' ELSE parent_id END parent_id FROM el""")
add("tax_retire", lambda s, d: longs(taxonomy.retire(R.elements(s, d), ["ASIA", "BUILDING"]), "rank"), f"{E} {_RANKS} FROM el WHERE element_id NOT IN ('ASIA', 'BUILDING') AND coalesce(parent_id, '') NOT IN ('ASIA', 'BUILDING')")

# --- combinations -------------------------------------------------------------------------------------------------------
L = f"WITH {R.SQL_LADDER}"
add("combos_ladder", lambda s, d: R.ladder(s, d).combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos")), f"{L} SELECT src, dst, count(*) n_combos FROM facts GROUP BY ALL")
MIX = f"WITH {R.SQL_RELAY_MIXED}"
add("combos_relay_mixed", lambda s, d: network.edge_counts(R.relay_mixed(s, d)), f"{MIX} SELECT src, dst, count(*) n_combos, count(DISTINCT concept) n_concepts FROM facts GROUP BY ALL")
add("combos_missing_all", lambda s, d: R.copies(s, d, "all").combos(), f"WITH {R.SQL_COPIES_ALL} SELECT src, dst, lang, quality FROM facts")
add("combos_missing_none", lambda s, d: R.copies(s, d, "none").combos(), f"WITH {R.SQL_COPIES_NONE} SELECT src, dst, lang, quality FROM facts")


def _grouped(s: SparkSession, d: str) -> Network:
    """Flows with groups: one group for each supplier nation and region hub, treatments from return flags."""
    rows = R.lines(s, d)
    flows = rows.select(F.concat_ws(">", "sn", "rh").alias("flow_id"), F.col("sn").alias("src"), F.col("rh").alias("dst")).distinct()
    word = F.when(F.col("flag") == "R", "modify").when(F.col("flag") == "A", "augment").otherwise("read")
    concepts = rows.select(F.concat(F.lit("G"), "sn").alias("group_id"), F.col("p_type").alias("element_id"), word.alias("treatment")).distinct()
    sets = rows.select(F.concat(F.lit("G"), "sn").alias("group_id"), F.concat_ws("/", "sn", "c_mktsegment").alias("set_id"), F.explode(F.array(F.struct(F.lit("business").alias("dim"), F.col("business").alias("element_id")), F.struct(F.lit("product").alias("dim"), F.col("c_mktsegment").alias("element_id")))).alias("x")).select("group_id", "set_id", "x.dim", "x.element_id").distinct()
    groups = flows.select("flow_id", F.concat(F.lit("G"), "src").alias("group_id"))
    return Network(R.DIMS, R.elements(s, d), flows=flows, flow_groups=groups, group_concepts=concepts, group_sets=sets)


GRP = f"""WITH {R.SQL_LINES}, {R.SQL_ELEMENTS}, gc AS (SELECT DISTINCT sn, rh, p_type, CASE flag WHEN 'R' THEN 'modify' WHEN 'A' THEN 'augment' ELSE 'read' END treatment FROM f),
gb AS (SELECT DISTINCT sn, seg, business FROM f), gp AS (SELECT DISTINCT sn, seg, b.leaf_id product FROM f JOIN lf b ON b.dim = 'product' AND b.element_id = f.seg),
facts AS (SELECT DISTINCT gc.sn src, gc.rh dst, a.leaf_id concept, gb.business, gp.product FROM gc JOIN lf a ON a.dim = 'concept' AND a.element_id = gc.p_type JOIN gb ON gb.sn = gc.sn JOIN gp ON gp.sn = gb.sn AND gp.seg = gb.seg)"""
add("combos_from_groups", lambda s, d: _grouped(s, d).combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos")), f"{GRP} SELECT src, dst, count(*) n_combos FROM facts GROUP BY ALL")
add("treatments_by_flow", lambda s, d: network.flow_treatments(_grouped(s, d)), f"{GRP} SELECT sn src, rh dst, treatment, count(DISTINCT p_type) n_elements FROM gc GROUP BY ALL")
add("metadata_compression", lambda s, d: network.compression(_grouped(s, d)), f"{GRP} SELECT (SELECT count(*) FROM (SELECT DISTINCT sn, p_type, treatment FROM gc)) + (SELECT count(*) FROM gb) + (SELECT count(*) FROM (SELECT DISTINCT sn, seg FROM f)) stored, (SELECT count(*) FROM facts) implied")


def _more_priorities(s: SparkSession, d: str) -> tuple[Network, DataFrame]:
    """Flows with groups, and a taxonomy in which one product leaf has two new ones below it."""
    new = s.range(2).select(F.lit("product").alias("dim"), F.concat(F.lit("BUILDING|1-URGENT|"), "id").alias("element_id"), F.concat(F.lit("BUILDING|1-URGENT|"), "id").alias("name"), F.lit(3).alias("rank"), F.lit("BUILDING|1-URGENT").alias("parent_id"))
    net = _grouped(s, d)
    return net, taxonomy.extend(net.elements, new)


def _refreshed(s: SparkSession, d: str) -> DataFrame:
    net, more = _more_priorities(s, d)
    return network.refreshed(net, more, [f"BUILDING|1-URGENT|{i}" for i in (0, 1)]).groupBy("src", "dst", "product").agg(F.count(F.lit(1)).alias("n_combos"))


add("refresh_after_extension", _refreshed, f"""{GRP} SELECT src, dst, product || CASE WHEN product = 'BUILDING|1-URGENT' THEN '|' || i ELSE '' END product, count(*) n_combos
FROM facts, (VALUES (0), (1)) t(i) WHERE i = 0 OR product = 'BUILDING|1-URGENT' GROUP BY ALL""")


def _regrouped(s: SparkSession, d: str) -> DataFrame:
    """One group anew from picks, another taken out: every flow that has them changes with them."""
    net = _grouped(s, d)
    concepts = net.group_concepts.where("group_id = 'GSN1'").select("element_id", "treatment")
    sets = s.range(1).select(F.lit("GSN0/own").alias("set_id"), F.lit("product").alias("dim"), F.lit("BUILDING").alias("element_id"))
    return admin.remove_group(admin.put_group(net, "GSN0", concepts, sets), "GSN2").combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"))


add("admin_groups", _regrouped, f"""{GRP} SELECT src, dst, count(*) n_combos FROM facts WHERE src NOT IN ('SN0', 'SN2') GROUP BY ALL
UNION ALL SELECT e.src, e.dst, count(*) FROM (SELECT DISTINCT src, dst FROM facts WHERE src = 'SN0') e, (SELECT DISTINCT leaf_id FROM gc JOIN lf ON lf.dim = 'concept' AND lf.element_id = gc.p_type WHERE gc.sn = 'SN1') c,
(SELECT DISTINCT leaf_id FROM lf l WHERE dim = 'business') b, (SELECT DISTINCT leaf_id FROM lf WHERE dim = 'product' AND element_id = 'BUILDING') p GROUP BY e.src, e.dst""")


def _csr(s: SparkSession, d: str) -> DataFrame:
    net, out = saved(R.ladder(s, d)), None
    for name, rows in (("created", net.created()), ("sent", net.sent()), ("received", net.received())):
        part = rows.groupBy("system_id").agg(F.count(F.lit(1)).alias("n")).select("system_id", F.lit(name).alias("part"), "n")
        out = part if out is None else out.unionByName(part)
    return out


add("created_sent_received", _csr, f"""{L} SELECT src system_id, 'created' part, count(*) n FROM facts WHERE src = dst GROUP BY src
UNION ALL SELECT system_id, 'sent', count(*) FROM (SELECT DISTINCT src system_id, {C3} FROM facts WHERE src <> dst) GROUP BY 1
UNION ALL SELECT system_id, 'received', count(*) FROM (SELECT DISTINCT dst system_id, {C3} FROM facts WHERE src <> dst) GROUP BY 1""")

# --- views and filters --------------------------------------------------------------------------------------------------
_NODES = """SELECT n.system_id, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {e}) x WHERE x.dst = n.system_id AND x.src <> x.dst) n_in,
(SELECT count(*) FROM (SELECT DISTINCT src, dst FROM {e}) x WHERE x.src = n.system_id AND x.src <> x.dst) n_out, EXISTS (SELECT 1 FROM {e} x WHERE x.src = n.system_id AND x.dst = n.system_id) creates
FROM (SELECT src system_id FROM {e} UNION SELECT dst FROM {e}) n"""
_three = lambda v: v.nodes.select("system_id", "n_in", "n_out", "creates")
add("view_whole", lambda s, d: _three(views.whole(saved(R.ladder(s, d)))), f"{L}, e AS (SELECT DISTINCT src, dst FROM facts) " + _NODES.format(e="e"))
_RELAY = f"WITH {R.SQL_RELAY}"


def _near(ids: str, e: str = "e0") -> str:
    return f"{e} AS (SELECT DISTINCT src, dst FROM facts), ids AS ({ids}), e AS (SELECT * FROM {e} WHERE src IN (SELECT i FROM ids) AND dst IN (SELECT i FROM ids)) SELECT e.src, e.dst, count(*) n_combos FROM e JOIN facts f2 ON f2.src = e.src AND f2.dst = e.dst GROUP BY ALL"


add("view_up1", lambda s, d: views.around(saved(R.ladder(s, d)), ["C7"], "up").edges, f"{L}, " + _near("SELECT 'C7' i UNION SELECT src FROM e0 WHERE dst = 'C7'"))
add("view_down1", lambda s, d: views.around(saved(R.ladder(s, d)), ["S3"], "down").edges, f"{L}, " + _near("SELECT 'S3' i UNION SELECT dst FROM e0 WHERE src = 'S3'"))
add("view_both2", lambda s, d: views.around(saved(R.relay(s, d)), ["S3"], "both", 2).edges, f"{_RELAY}, " + _near("SELECT 'S3' i UNION SELECT src FROM e0 WHERE dst = 'S3' UNION SELECT a.src FROM e0 a JOIN e0 b ON a.dst = b.src WHERE b.dst = 'S3' UNION SELECT dst FROM e0 WHERE src = 'S3' UNION SELECT b.dst FROM e0 a JOIN e0 b ON a.dst = b.src WHERE a.src = 'S3'"))


def _expanded(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.ladder(s, d))
    return views.expand(net, views.around(net, ["C7"], "up"), "RH1", "up").edges.select("src", "dst", "n_combos")


add("view_expand", _expanded, f"""{L}, e0 AS (SELECT src, dst, count(*) n_combos FROM facts GROUP BY ALL), a AS (SELECT 'C7' i UNION SELECT src FROM e0 WHERE dst = 'C7'), b AS (SELECT 'RH1' i UNION SELECT src FROM e0 WHERE dst = 'RH1')
SELECT src, dst, n_combos FROM e0 WHERE (src IN (SELECT i FROM a) AND dst IN (SELECT i FROM a)) OR (src IN (SELECT i FROM b) AND dst IN (SELECT i FROM b))""")
MIXR = f"WITH {R.SQL_RELAY_MIXED_RAW}"
LEAF = "ECONOMY|Brand#2"


def _mixed_filter(f: Filter) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        net = R.relay_mixed(s, d, lower=False)
        if (f.correlation, f.granularity) == ("combination", "element"):
            rows = matching_rows(net.facts, net.elements, f, net.dims)
            return rows.groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_rows"))
        return keep_edges(net.facts, net.elements, f, net.dims)
    return run


_ANY = f"(SELECT ancestor_id FROM clo WHERE dim = 'concept' AND element_id = '{LEAF}' UNION SELECT element_id FROM clo WHERE dim = 'concept' AND ancestor_id = '{LEAF}')"
_EXACT = f"(SELECT ancestor_id FROM clo WHERE dim = 'concept' AND element_id = '{LEAF}')"
_ONE = Filter({"concept": [LEAF]})
add("filter_any", _mixed_filter(_ONE), f"{MIXR} SELECT src, dst, count(*) n_rows FROM raw WHERE concept IN {_ANY} GROUP BY ALL")
add("filter_exact", _mixed_filter(Filter({"concept": [LEAF]}, "exact")), f"{MIXR} SELECT src, dst, count(*) n_rows FROM raw WHERE concept IN {_EXACT} GROUP BY ALL")
_COARSE = "(SELECT element_id FROM clo WHERE dim = 'concept' AND ancestor_id = 'ECONOMY')"
add("filter_any_coarse", _mixed_filter(Filter({"concept": ["ECONOMY"]})), f"{MIXR} SELECT src, dst, count(*) n_rows FROM raw WHERE concept IN {_COARSE} GROUP BY ALL")
_two = {"concept": ["ECONOMY"], "product": ["BUILDING"]}
add("filter_any_edge", _mixed_filter(Filter(_two, correlation="edge")), f"{MIXR} SELECT DISTINCT src, dst FROM raw r WHERE EXISTS (SELECT 1 FROM raw x WHERE x.src = r.src AND x.dst = r.dst AND x.concept IN {_COARSE}) AND EXISTS (SELECT 1 FROM raw x WHERE x.src = r.src AND x.dst = r.dst AND x.product = 'BUILDING')")
add("filter_exact_coverage", _mixed_filter(Filter({"concept": ["ECONOMY"]}, "exact", "coverage")), f"""{MIXR} SELECT src, dst FROM (SELECT DISTINCT raw.src, raw.dst, lf.leaf_id FROM raw JOIN lf ON lf.dim = 'concept' AND lf.element_id = raw.concept WHERE lf.leaf_id IN (SELECT leaf_id FROM lf WHERE dim = 'concept' AND element_id = 'ECONOMY'))
GROUP BY src, dst HAVING count(*) = (SELECT count(DISTINCT leaf_id) FROM lf WHERE dim = 'concept' AND element_id = 'ECONOMY')""")


def _cnf(wanted: dict) -> Query:
    return lambda s, d: filtered(R.ladder(s, d), Filter(wanted)).combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"))


_LE = f"{L}, {R.SQL_ELEMENTS}"
_W2 = "concept IN (SELECT leaf_id FROM lf WHERE dim = 'concept' AND element_id IN ('ECONOMY', 'PROMO')) AND business IN (SELECT leaf_id FROM lf WHERE dim = 'business' AND element_id = 'AFRICA')"
_W3 = _W2 + " AND product IN (SELECT leaf_id FROM lf WHERE dim = 'product' AND element_id = 'BUILDING')"
_w2 = {"concept": ["ECONOMY", "PROMO"], "business": ["AFRICA"]}
add("filter_cnf_two_groups", _cnf(_w2), f"{_LE} SELECT src, dst, count(*) n_combos FROM facts WHERE {_W2} GROUP BY ALL")
add("filter_cnf_three_groups", _cnf(_w2 | {"product": ["BUILDING"]}), f"{_LE} SELECT src, dst, count(*) n_combos FROM facts WHERE {_W3} GROUP BY ALL")
add("filter_hidden_nodes", lambda s, d: hidden_systems(saved(R.ladder(s, d)), Filter(_w2 | {"product": ["BUILDING"]})), f"{_LE}, k AS (SELECT * FROM facts WHERE {_W3}) SELECT system_id FROM (SELECT src system_id FROM facts UNION SELECT dst FROM facts) WHERE system_id NOT IN (SELECT src FROM k UNION SELECT dst FROM k)")
add("edge_labels", lambda s, d: views.edge_labels(saved(R.ladder(s, d)), "concept"), f"""{_LE}, h AS (SELECT DISTINCT src, dst, concept leaf_id FROM facts), z AS (SELECT element_id, count(DISTINCT leaf_id) n FROM lf WHERE dim = 'concept' GROUP BY 1),
fu AS (SELECT h.src, h.dst, lf.element_id FROM h JOIN (SELECT DISTINCT element_id, leaf_id FROM lf WHERE dim = 'concept') lf ON lf.leaf_id = h.leaf_id JOIN z ON z.element_id = lf.element_id GROUP BY h.src, h.dst, lf.element_id, z.n HAVING count(*) = z.n)
SELECT src, dst, string_agg(element_id, ',' ORDER BY element_id) labels FROM fu WHERE NOT EXISTS (SELECT 1 FROM clo c JOIN fu g ON g.element_id = c.ancestor_id WHERE c.dim = 'concept' AND c.distance > 0 AND c.element_id = fu.element_id AND g.src = fu.src AND g.dst = fu.dst) GROUP BY src, dst""")
add("locate_systems", lambda s, d: views.locate(saved(R.ladder(s, d)), Filter(_w2)), f"""{_LE}, k AS (SELECT * FROM facts WHERE {_W2}) SELECT src system_id, 'creates' AS role, count(*) n_combos FROM (SELECT DISTINCT src, {C3} FROM k WHERE src = dst) GROUP BY 1
UNION ALL SELECT src, 'sends', count(*) FROM (SELECT DISTINCT src, {C3} FROM k WHERE src <> dst) GROUP BY 1 UNION ALL SELECT dst, 'receives', count(*) FROM (SELECT DISTINCT dst, {C3} FROM k WHERE src <> dst) GROUP BY 1""")


# --- tracing ------------------------------------------------------------------------------------------------------------
def _sql_trace(pre: str, targets: str, way: str = "up", dims: str = C3, seed: str = "", name: str = "st") -> str:
    near, far = ("dst", "src") if way == "up" else ("src", "dst")
    on = " AND ".join(f"x.{c} = {name}.{c}" for c in dims.split(", "))
    return f"WITH RECURSIVE {pre}, {name} AS (SELECT {near} target, {near} system_id, {dims} FROM facts WHERE {near} IN ({targets}){seed} UNION SELECT {name}.target, x.{far}, {', '.join('x.' + c for c in dims.split(', '))} FROM {name} JOIN facts x ON x.{near} = {name}.system_id AND {on})"


def _trace(recipe, targets: list[str], way: str = "up") -> Query:
    return lambda s, d: trace.trace(saved(recipe(s, d)), targets, way).nodes().select("target", "system_id", "n_combos")


_COUNT = " SELECT target, system_id, count(*) n_combos FROM st GROUP BY ALL"
add("trace_up_dag", _trace(R.ladder, ["C7"]), _sql_trace(R.SQL_LADDER, "'C7'") + _COUNT)
add("trace_down_dag", _trace(R.ladder, ["S3"], "down"), _sql_trace(R.SQL_LADDER, "'S3'", "down") + _COUNT)
add("trace_up_hub", _trace(R.ladder, ["RH1"]), _sql_trace(R.SQL_LADDER, "'RH1'") + _COUNT)
add("trace_up_cyclic", _trace(R.exchange, ["N3"]), _sql_trace(R.SQL_EXCHANGE, "'N3'", dims="concept, product") + _COUNT)
add("trace_down_cyclic", _trace(R.exchange, ["N3"], "down"), _sql_trace(R.SQL_EXCHANGE, "'N3'", "down", "concept, product") + _COUNT)
add("trace_down_deep", _trace(R.relay, ["S3"], "down"), _sql_trace(R.SQL_RELAY, "'S3'", "down") + _COUNT)
add("trace_mixed_levels", _trace(R.relay_mixed, ["S3"]), _sql_trace(R.SQL_RELAY_MIXED, "'S3'") + _COUNT)


def _laminar(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.relay_mixed(s, d, lower=False))
    states = trace.trace_laminar(net, net.elements, ["S3"])
    return trace.lowered(states, net.elements, net.dims).groupBy("target", "system_id").agg(F.count(F.lit(1)).alias("n_combos"))


add("trace_laminar", _laminar, _sql_trace(R.SQL_RELAY_MIXED, "'S3'") + _COUNT)
add("trace_multi_target", _trace(R.ladder, ["C7", "C11", "C13"]), _sql_trace(R.SQL_LADDER, "'C7', 'C11', 'C13'") + _COUNT)


def _with_filter(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.ladder(s, d))
    seed = matching_rows(net.combos().select(*net.dims).distinct(), net.elements, Filter({"concept": ["ECONOMY", "PROMO"]}), net.dims)
    return trace.trace(net, ["C7"], seed=seed).nodes().select("target", "system_id", "n_combos")


add("trace_filtered", _with_filter, _sql_trace(f"{R.SQL_LADDER}, {R.SQL_ELEMENTS}", "'C7'", seed=" AND concept IN (SELECT leaf_id FROM lf WHERE dim = 'concept' AND element_id IN ('ECONOMY', 'PROMO'))") + _COUNT)


def _flow_filter(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.ladder(s, d))
    keep = keep_edges(net.combos(), net.elements, Filter({"concept": ["ECONOMY"], "product": ["BUILDING"]}), net.dims)
    return trace.trace(net, ["RH1"], keep=keep).nodes().select("target", "system_id", "n_combos")


add("trace_filtered_flow", _flow_filter, _sql_trace(f"{R.SQL_LADDER.replace('facts AS', 'facts0 AS')}, {R.SQL_ELEMENTS}, facts AS (SELECT * FROM facts0 WHERE (src, dst) IN (SELECT src, dst FROM facts0 WHERE concept IN (SELECT leaf_id FROM lf WHERE dim = 'concept' AND element_id = 'ECONOMY') AND product IN (SELECT leaf_id FROM lf WHERE dim = 'product' AND element_id = 'BUILDING')))", "'RH1'") + _COUNT)


def _seeded(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.ladder(s, d))
    seed = matching_rows(net.combos().select(*net.dims).distinct(), net.elements, Filter({"concept": ["PROMO"], "business": ["NATION_3"], "product": ["MACHINERY"]}), net.dims)
    return trace.trace(net, ["RH1"], seed=seed).nodes().select("target", "system_id", "n_combos")


add("trace_seeded", _seeded, _sql_trace(f"{R.SQL_LADDER}, {R.SQL_ELEMENTS}", "'RH1'", seed=" AND concept IN (SELECT leaf_id FROM lf WHERE dim = 'concept' AND element_id = 'PROMO') AND business = 'NATION_3' AND product IN (SELECT leaf_id FROM lf WHERE dim = 'product' AND element_id = 'MACHINERY')") + _COUNT)


def _paths(s: SparkSession, d: str) -> DataFrame:
    return trace.trace_paths(saved(R.ladder(s, d)), "C7").where("status = 'kept'").select("target", "path", "n_combos")


_PATHS = f"""WITH RECURSIVE {R.SQL_LADDER}, p AS (SELECT DISTINCT ['C7'] path, {C3} FROM facts WHERE dst = 'C7' UNION SELECT list_append(p.path, x.src), x.concept, x.business, x.product FROM p JOIN facts x ON x.dst = p.path[-1] AND x.concept = p.concept AND x.business = p.business AND x.product = p.product
WHERE NOT list_contains(p.path, x.src) OR (x.src = p.path[-1] AND (len(p.path) = 1 OR p.path[-2] <> x.src)))"""
add("trace_paths", _paths, f"{_PATHS} SELECT 'C7' target, array_to_string(path, '>') path, count(*) n_combos FROM p GROUP BY ALL")
add("trace_edges", lambda s, d: trace.trace(saved(R.ladder(s, d)), ["C7"]).edges(), _sql_trace(R.SQL_LADDER, "'C7'") + f" SELECT st.target, x.src, x.dst, count(*) n_combos FROM st JOIN facts x ON x.dst = st.system_id AND x.concept = st.concept AND x.business = st.business AND x.product = st.product GROUP BY ALL")


def _sql_ends(near: str, far: str, dims: str) -> str:
    on = " AND ".join(f"x.{c} = st.{c}" for c in dims.split(", "))
    return f""", n AS (SELECT target, system_id, count(*) n_combos FROM st GROUP BY ALL), g AS (SELECT st.target, st.system_id, bool_or(x.src = x.dst) is_creator, bool_or(x.src <> x.dst) fed FROM st JOIN facts x ON x.{near} = st.system_id AND {on} GROUP BY ALL)
SELECT n.target, n.system_id, n.n_combos, coalesce(g.is_creator, false) is_creator, NOT coalesce(g.fed, false) is_terminal FROM n LEFT JOIN g USING (target, system_id) WHERE coalesce(g.is_creator, false) OR NOT coalesce(g.fed, false)"""


_ends = lambda r: r.origins().select("target", "system_id", "n_combos", "is_creator", "is_terminal")
add("trace_origins", lambda s, d: _ends(trace.trace(saved(R.exchange(s, d)), ["N3"])), _sql_trace(R.SQL_EXCHANGE, "'N3'", dims="concept, product") + _sql_ends("dst", "src", "concept, product"))
add("trace_destinations", lambda s, d: _ends(trace.trace(saved(R.ladder(s, d)), ["S3"], "down")), _sql_trace(R.SQL_LADDER, "'S3'", "down") + _sql_ends("src", "dst", C3))
_hops = f"""hp AS (SELECT 0 hop, 'C7' system_id, {C3} FROM facts WHERE dst = 'C7' UNION SELECT hop + 1, x.src, x.concept, x.business, x.product FROM hp JOIN facts x ON x.dst = hp.system_id AND x.concept = hp.concept AND x.business = hp.business AND x.product = hp.product WHERE x.src <> x.dst),
mh AS (SELECT system_id, {C3}, min(hop) hop FROM hp GROUP BY ALL)"""
add("trace_witness", lambda s, d: longs(trace.trace(saved(R.ladder(s, d)), ["C7"]).witness(), "hop"), f"""WITH RECURSIVE {R.SQL_LADDER}, {_hops}, c AS (SELECT a.system_id, b.system_id via, a.hop FROM mh a JOIN facts x ON x.src = a.system_id AND x.concept = a.concept AND x.business = a.business AND x.product = a.product JOIN mh b ON b.system_id = x.dst AND b.concept = a.concept AND b.business = a.business AND b.product = a.product AND b.hop + 1 = a.hop)
SELECT 'C7' target, system_id, arg_min(via, (hop, via)) via, CAST(min(hop) AS BIGINT) hop FROM c GROUP BY system_id""")
add("trace_hops", lambda s, d: longs(trace.trace(saved(R.ladder(s, d)), ["C7"], max_hops=2).nodes().select("target", "system_id", "hop", "n_combos"), "hop"), f"WITH RECURSIVE {R.SQL_LADDER}, {_hops} SELECT 'C7' target, system_id, CAST(min(hop) AS BIGINT) hop, count(*) n_combos FROM mh WHERE hop <= 2 GROUP BY system_id")

# --- impact, faults, critical systems ---------------------------------------------------------------------------------
add("impact_retire", lambda s, d: trace.retirement_impact(R.ladder(s, d), "S3"), f"""WITH RECURSIVE {R.SQL_LADDER}, hit AS (SELECT 'S3' system_id, {C3} FROM facts WHERE src = 'S3' UNION SELECT x.dst, x.concept, x.business, x.product FROM hit JOIN facts x ON x.src = hit.system_id AND x.concept = hit.concept AND x.business = hit.business AND x.product = hit.product),
mine AS (SELECT * FROM facts WHERE src <> 'S3' AND dst <> 'S3' AND ({C3}) IN (SELECT ({C3}) FROM hit)), alive AS (SELECT src system_id, {C3} FROM mine WHERE src = dst UNION SELECT src, {C3} FROM mine m WHERE NOT EXISTS (SELECT 1 FROM facts x WHERE x.src <> x.dst AND x.dst = m.src AND x.concept = m.concept AND x.business = m.business AND x.product = m.product)
UNION SELECT x.dst, x.concept, x.business, x.product FROM alive JOIN mine x ON x.src = alive.system_id AND x.concept = alive.concept AND x.business = alive.business AND x.product = alive.product)
SELECT h.system_id, count(*) - count(a.system_id) n_lost_combos, count(a.system_id) n_still_fed_combos, count(a.system_id) = 0 fully_lost FROM (SELECT DISTINCT * FROM hit WHERE system_id <> 'S3') h LEFT JOIN (SELECT DISTINCT * FROM alive) a ON a.system_id = h.system_id AND a.concept = h.concept AND a.business = h.business AND a.product = h.product GROUP BY h.system_id""")
add("fault_sources", lambda s, d: trace.fault_sources(saved(R.ladder(s, d)), ["C7", "C11", "C13"]).select("system_id", "n_explained"), _sql_trace(R.SQL_LADDER, "'C7', 'C11', 'C13'") + " SELECT system_id, count(DISTINCT target) n_explained FROM st WHERE system_id <> target GROUP BY system_id")
_TOP = "SELECT system_id, '{m}' measure, value, rank() OVER (ORDER BY value DESC) rnk FROM (SELECT * FROM v ORDER BY value DESC, system_id LIMIT 10)"
_crit = lambda recipe, m: lambda s, d: longs(trace.critical(saved(recipe(s, d)), 10, m), "rnk")
add("critical_degree", _crit(R.ladder, "degree"), f"{L}, e AS (SELECT DISTINCT src, dst FROM facts WHERE src <> dst), v AS (SELECT a system_id, count(DISTINCT b) AS value FROM (SELECT src a, dst b FROM e UNION SELECT dst, src FROM e) GROUP BY a) " + _TOP.format(m="degree"))
add("critical_combos", _crit(R.ladder, "combos"), f"{L}, v AS (SELECT a system_id, count(*) AS value FROM (SELECT src a, {C3} FROM facts UNION SELECT dst, {C3} FROM facts) GROUP BY a) " + _TOP.format(m="combos"))
_all = "SELECT src FROM facts"
add("critical_reach", _crit(R.exchange, "reach"), _sql_trace(R.SQL_EXCHANGE, _all, "down", "concept, product") + ", v AS (SELECT target system_id, count(DISTINCT system_id) AS value FROM st WHERE system_id <> target GROUP BY target) " + _TOP.format(m="reach"))
add("critical_reach_hll", _crit(R.exchange, "reach_hll"))

# --- validation ---------------------------------------------------------------------------------------------------------
_VAL = f""", sent AS (SELECT DISTINCT src system_id, {C3} FROM facts WHERE src <> dst), cov AS (SELECT DISTINCT dst system_id, {C3} FROM facts), un AS (SELECT * FROM sent EXCEPT SELECT * FROM cov),
val AS (SELECT n.system_id, coalesce(a.c, 0) n_sent, coalesce(b.c, 0) n_unexplained, CASE WHEN coalesce(b.c, 0) = 0 THEN 'pass' ELSE 'fail' END status FROM (SELECT src system_id FROM facts UNION SELECT dst FROM facts) n
LEFT JOIN (SELECT system_id, count(*) c FROM sent GROUP BY 1) a USING (system_id) LEFT JOIN (SELECT system_id, count(*) c FROM un GROUP BY 1) b USING (system_id))"""
GAP = f"WITH {R.SQL_LADDER_GAP}"
add("validate_clean", lambda s, d: validate.validate(saved(R.ladder(s, d))), f"{L}{_VAL} SELECT * FROM val")
add("validate_gap", lambda s, d: validate.validate(saved(R.ladder_gap(s, d))), f"{GAP}{_VAL} SELECT * FROM val")
add("validate_one", lambda s, d: validate.validate(saved(R.ladder_gap(s, d)), ["SN3"]), f"{GAP}{_VAL} SELECT * FROM val WHERE system_id = 'SN3'")
_shown = "src LIKE 'SN%' AND dst IN ('RH1', 'RH2') OR src IN ('RH1', 'RH2')"


def _displayed(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.ladder_gap(s, d))
    return validate.validate(net, flows=net.combos().where(_shown).select("src", "dst"))


add("validate_displayed", _displayed, f"{GAP}, shown AS (SELECT * FROM facts WHERE {_shown}){_VAL.replace('FROM facts', 'FROM shown')} SELECT * FROM val")
add("validate_unexplained", lambda s, d: validate.unexplained(saved(R.ladder_gap(s, d))), f"{GAP}{_VAL} SELECT * FROM un")
add("validate_repair", lambda s, d: validate.repair_hints(saved(R.ladder_gap(s, d))).groupBy("system_id", "other_sender").agg(F.count(F.lit(1)).alias("n")), f"{GAP}{_VAL} SELECT un.system_id, o.system_id other_sender, count(*) n FROM un JOIN sent o ON o.concept = un.concept AND o.business = un.business AND o.product = un.product AND o.system_id <> un.system_id GROUP BY ALL")
add("validate_share", lambda s, d: validate.explained_share(saved(R.ladder_gap(s, d))), f"{GAP}{_VAL} SELECT system_id, n_sent, n_sent - n_unexplained n_explained FROM val WHERE n_sent > 0")
add("redundant_creation", lambda s, d: validate.redundant_creation(R.ladder(s, d)), f"{L} SELECT {C3}, count(DISTINCT src) n_systems FROM facts WHERE src = dst GROUP BY ALL HAVING count(DISTINCT src) > 1")
add("redundant_transmission", lambda s, d: validate.redundant_transmission(R.ladder(s, d)), f"{L} SELECT dst system_id, {C3}, count(DISTINCT src) n_systems FROM facts WHERE src <> dst GROUP BY ALL HAVING count(DISTINCT src) > 1")
add("redundant_storage", lambda s, d: validate.redundant_storage(R.copies(s, d)), f"WITH {R.SQL_COPIES_ALL} SELECT lang, quality, count(DISTINCT dst) n_systems FROM facts GROUP BY ALL HAVING count(DISTINCT dst) > 1")

# --- observations -------------------------------------------------------------------------------------------------------
_events = lambda s, d: slices.build(table(s, d, "events"), "user_id", "event_type", ["ts", "event_id"])
_SL = "WITH sl AS (SELECT CAST(user_id AS VARCHAR) material, row_number() OVER w seq, event_type source, lead(event_type) OVER w destination FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))"
add("slice_order", lambda s, d: longs(_events(s, d).select("material", "seq", "source", "destination", "unchanged"), "seq"), f"{_SL} SELECT material, seq, source, destination, coalesce(source = destination, false) unchanged FROM sl")
add("slice_counts", lambda s, d: slices.unique_counts(_events(s, d)), f"{_SL} SELECT (SELECT count(*) FROM sl) n_slices, (SELECT count(source) + count(destination) FROM sl) n_mentions, (SELECT count(DISTINCT material) FROM sl) n_materials, (SELECT count(*) FROM (SELECT source FROM sl UNION SELECT destination FROM sl WHERE destination IS NOT NULL)) n_steps")
add("slice_unchanged", lambda s, d: slices.unchanged(_events(s, d)), f"{_SL} SELECT source, destination, count(*) n, CAST(sum(CASE WHEN source = destination THEN 1 ELSE 0 END) AS BIGINT) n_unchanged FROM sl WHERE destination IS NOT NULL GROUP BY ALL")
add("slice_impacted", lambda s, d: longs(slices.impacted(_events(s, d), F.col("source") == "error"), "from_seq"), f"{_SL}, b AS (SELECT material, min(seq) from_seq FROM sl WHERE source = 'error' GROUP BY 1) SELECT material, from_seq, count(*) n_after FROM sl JOIN b USING (material) WHERE seq >= from_seq GROUP BY ALL")
add("slice_dialog", lambda s, d: slices.hand_offs(slices.build(table(s, d, "conversations"), "conv_id", "role", ["turn", "role"])), "WITH x AS (SELECT role src, lead(role) OVER (PARTITION BY conv_id ORDER BY turn, role) dst FROM conversations) SELECT src, dst, count(*) n FROM x WHERE dst IS NOT NULL GROUP BY ALL")
add("slice_handoff", lambda s, d: slices.hand_offs(_events(s, d)), f"{_SL} SELECT source src, destination dst, count(*) n FROM sl WHERE destination IS NOT NULL GROUP BY ALL")


# --- triples ------------------------------------------------------------------------------------------------------------
def _inventory(s: SparkSession, d: str) -> DataFrame:
    sup = table(s, d, "supplier").join(table(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    return triples.ingest(sup, [Template("sys:{s_suppkey}", [("name", "s_name", [T.trim], ""), ("in", "n_name", [T.trim], ""), ("type", "n_name", [lambda c: F.lit("supplier")], "")])])


_TR = "WITH tr AS (SELECT 'sys:' || s_suppkey s, 'name' p, trim(s_name) o FROM supplier JOIN nation ON n_nationkey = s_nationkey UNION SELECT 'sys:' || s_suppkey, 'in', n_name FROM supplier JOIN nation ON n_nationkey = s_nationkey UNION SELECT 'sys:' || s_suppkey, 'type', 'supplier' FROM supplier JOIN nation ON n_nationkey = s_nationkey)"
add("ingest_triples", _inventory, f"{_TR} SELECT * FROM tr")
add("ingest_links", lambda s, d: triples.ingest(table(s, d, "events"), [Template("ev:{event_id}", [("on", "ts", [T.date()], ""), ("type", "event_type", [T.mapped({"click": "Interaction", "view": "Interaction"})], "")])]).groupBy("p", "o").agg(F.count(F.lit(1)).alias("n")), "SELECT 'on' p, strftime(ts, '%Y-%m-%d') o, count(*) n FROM events GROUP BY 2 UNION ALL SELECT 'type', CASE WHEN event_type IN ('click', 'view') THEN 'Interaction' ELSE event_type END, count(*) FROM events GROUP BY 2")
_flow_triples = lambda s, d: triples.from_network(R.exchange(s, d))
add("bgp_flows", lambda s, d: triples.match(_flow_triples(s, d), Match([Pattern("?e", "from", "?a"), Pattern("?e", "has_product", "BUILDING"), Pattern("?e", "to", "N3")], ["a"])), f"WITH {R.SQL_EXCHANGE} SELECT DISTINCT src a FROM facts WHERE dst = 'N3' AND product = 'BUILDING'")
add("bgp_optional", lambda s, d: triples.match(_inventory(s, d), Match([Pattern("?s", "type", "supplier")], ["s", "n"], [[Pattern("?s", "in", "NATION_3"), Pattern("?s", "name", "?n")]])), f"{_TR} SELECT DISTINCT a.s, b.o n FROM tr a LEFT JOIN (SELECT x.s, y.o FROM tr x JOIN tr y ON y.s = x.s AND y.p = 'name' WHERE x.p = 'in' AND x.o = 'NATION_3') b ON b.s = a.s WHERE a.p = 'type'")


def _hops_of(s: SparkSession, d: str) -> DataFrame:
    e = R.exchange(s, d).edges().select(F.col("src").alias("s"), F.lit("feeds").alias("p"), F.col("dst").alias("o"))
    return triples.path(e, "feeds", "N3")


add("bgp_path", _hops_of, f"WITH RECURSIVE {R.SQL_EXCHANGE}, p AS (SELECT src s, dst o FROM facts WHERE src = 'N3' UNION SELECT p.s, x.dst FROM p JOIN facts x ON x.src = p.o) SELECT s, o FROM p")


def _part_of(s: SparkSession, d: str) -> DataFrame:
    tx = R.elements(s, d).where("parent_id is not null").select(F.col("element_id").alias("s"), F.lit("part_of").alias("p"), F.col("parent_id").alias("o"))
    ex = R.exchange(s, d).combos()
    ends = ex.select(F.concat_ws("~", "src", "dst").alias("s"), "src", "dst").distinct()
    e = ends.select("s", F.lit("from").alias("p"), F.col("src").alias("o")).unionByName(ends.select("s", F.lit("to").alias("p"), F.col("dst").alias("o")))
    return triples.infer(tx.unionByName(e)).groupBy("p").agg(F.count(F.lit(1)).alias("n"))


add("infer_types", _part_of, f"WITH {R.SQL_EXCHANGE}, {R.SQL_ELEMENTS}, e AS (SELECT DISTINCT src, dst FROM facts) SELECT 'part_of' p, (SELECT count(*) FROM (SELECT DISTINCT element_id, ancestor_id FROM clo WHERE distance > 0)) n UNION ALL SELECT 'from', (SELECT count(*) FROM e) UNION ALL SELECT 'to', (SELECT count(*) FROM e) UNION ALL SELECT 'creates', (SELECT count(*) FROM e WHERE src = dst)")
add("roundtrip", lambda s, d: triples.to_network(_flow_triples(s, d), ["concept", "product"]).combos(), f"WITH {R.SQL_EXCHANGE} SELECT src, dst, concept, product FROM facts")
_CLAUSES = [Pattern("?e", "has_concept", "?c"), Pattern("?e", "from", "?a"), Pattern("?e", "has_product", "BUILDING"), Pattern("?e", "to", "N3")]


def _clause_rows(s: SparkSession, d: str) -> DataFrame:
    tr = Scratch(s).save(_flow_triples(s, d), "triples", release=False)
    rows = [r | {"how": how} for how in ("selective", "given") for r in planner.plan_table(tr, _CLAUSES, how)]
    return local_table(s, rows, "how:string,position:bigint,pattern:string,est_rows:bigint,rows:bigint")


add("clause_order_rows", _clause_rows)
_same = f"WITH {R.SQL_EXCHANGE} SELECT DISTINCT concept c, src a FROM facts WHERE product = 'BUILDING' AND dst = 'N3'"
add("clause_order_same", lambda s, d: triples.match(_flow_triples(s, d), Match(_CLAUSES, ["c", "a"], order="given")), _same)
add("clause_order_planned", lambda s, d: triples.match(_flow_triples(s, d), Match(_CLAUSES, ["c", "a"])), _same)

# --- fusion -------------------------------------------------------------------------------------------------------------
_pairs = lambda net: net.combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"))


def _fused(by: str, **how) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        return fusion.run(fusion.partition(_pairs(saved(R.ladder(s, d))), by, 4), ["src", "dst", "n_combos"], **how)
    return run


_pairs_sql = f"{L} SELECT src, dst, count(*) n_combos FROM facts GROUP BY ALL"
add("fuse_by_producer", _fused("src"), _pairs_sql)
add("fuse_by_consumer", _fused("dst"), _pairs_sql)
add("fuse_parallel_jobs", _fused("src", single_plan=False), _pairs_sql)
add("fuse_serial_jobs", _fused("src", single_plan=False, parallel=False), _pairs_sql)


def _aligned(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.ladder(s, d))
    sent = net.sent().groupBy("system_id").agg(F.count(F.lit(1)).alias("n_sent"))
    got = net.received().groupBy("system_id").agg(F.count(F.lit(1)).alias("n_received"))
    return fusion.run([sent, got], ["system_id"], keep_non_overlapping=True, how="align")


add("fuse_align", _aligned, f"{L} SELECT system_id, n_sent, n_received FROM (SELECT src system_id, count(*) n_sent FROM (SELECT DISTINCT src, {C3} FROM facts WHERE src <> dst) GROUP BY 1) FULL JOIN (SELECT dst system_id, count(*) n_received FROM (SELECT DISTINCT dst, {C3} FROM facts WHERE src <> dst) GROUP BY 1) USING (system_id)")


# --- administration and reports -----------------------------------------------------------------------------------------
def _edited(s: SparkSession, d: str) -> DataFrame:
    net = _grouped(s, d)
    systems = table(s, d, "nation").select(F.concat(F.lit("SN"), "n_nationkey").alias("system_id"), F.col("n_name").alias("name"), F.lit("database").alias("node_type"), F.lit(None).cast("string").alias("description"))
    from dataclasses import replace

    net = replace(net, systems=systems)
    extra = s.range(1).select(F.lit("X1").alias("system_id"), F.lit("new").alias("name"), F.lit("report").alias("node_type"), F.lit(None).cast("string").alias("description"))
    net = admin.link(admin.put_systems(net, extra), "SN3>X1", "SN3", "X1", ["GSN3"])
    net = admin.remove_systems(net, ["SN4"], cascade=True)
    return net.combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"))


add("admin_add_remove", _edited, f"{GRP}, a AS (SELECT src, dst, count(*) n_combos FROM facts GROUP BY ALL) SELECT * FROM a WHERE src <> 'SN4' UNION ALL SELECT 'SN3', 'X1', n_combos FROM a WHERE src = 'SN3'")
add("report_text", lambda s, d: reports.flow_report(R.exchange(s, d)), f"WITH {R.SQL_EXCHANGE} SELECT src, dst, src || ' -> ' || dst || ': ' || count(*) || ' combinations; concept=' || string_agg(DISTINCT concept, ',' ORDER BY concept) || '; product=' || string_agg(DISTINCT product, ',' ORDER BY product) line FROM facts GROUP BY src, dst")
add("report_cube", lambda s, d: reports.cube(R.exchange(s, d), ["concept", "product"]), f"WITH {R.SQL_EXCHANGE} SELECT concept, product, count(*) n_flow_combos, count(DISTINCT (src, dst)) n_edges, CAST(grouping(concept, product) AS BIGINT) AS level FROM facts GROUP BY CUBE (concept, product)")


def _sql_stats(extra: str = "") -> str:
    m = {
        "n_edges": "SELECT count(*) FROM (SELECT DISTINCT src, dst FROM facts)", "n_flow_combos": "SELECT count(*) FROM facts", "n_distinct_combos": f"SELECT count(*) FROM (SELECT DISTINCT {C3} FROM facts)",
        "n_reflexive_edges": "SELECT count(DISTINCT src) FROM facts WHERE src = dst", "n_linked_systems": "SELECT count(*) FROM (SELECT src FROM facts UNION SELECT dst FROM facts)", "n_sending_systems": "SELECT count(DISTINCT src) FROM facts WHERE src <> dst",
        **{f"n_leaves_{c}": f"SELECT count(DISTINCT {c}) FROM facts" for c in R.DIMS}, "n_elements": "SELECT count(*) FROM (SELECT DISTINCT dim, element_id FROM el)", "n_tiers": "SELECT max(rank) FROM el",
    }
    return " UNION ALL ".join(f"SELECT '{k}' metric, CAST(({q}) AS BIGINT) AS value" for k, q in m.items()) + extra


add("network_stats", lambda s, d: reports.network_stats(saved(R.ladder(s, d))), f"{_LE} {_sql_stats()}")
add("paper_shape_stats", lambda s, d: reports.network_stats(saved(R.paper_shape(s, d))), f"WITH {R.SQL_PAPER_SHAPE}, {R.SQL_ELEMENTS} " + _sql_stats(" UNION ALL SELECT 'n_systems', (SELECT count(DISTINCT system_id) FROM sys) UNION ALL SELECT 'n_isolated_systems', (SELECT count(*) FROM sys WHERE system_id NOT IN (SELECT src FROM facts UNION SELECT dst FROM facts))"))


# --- discovery ----------------------------------------------------------------------------------------------------------
def _reconciled(s: SparkSession, d: str) -> DataFrame:
    rows = R._relay(R.lines(s, d), F.col("p_type"))
    rows = Scratch(s).save(rows.select("src", "dst", "o_orderdate"), "relay", release=False)
    return discover.reconcile(rows.where("o_orderdate < timestamp_ntz'1998-07-01'"), rows.where("o_orderdate >= timestamp_ntz'1998-01-01'"))


_RL = f"WITH {R.SQL_LINES}, r AS (SELECT od, s src, lead(s) OVER (PARTITION BY ok ORDER BY ln, sk, pk, sd) dst FROM f), q AS (SELECT * FROM r WHERE dst IS NOT NULL)"
add("discover_reconcile", _reconciled, f"""{_RL} SELECT coalesce(a.src, b.src) src, coalesce(a.dst, b.dst) dst, CASE WHEN a.src IS NULL THEN 'new' WHEN b.src IS NULL THEN 'stale' ELSE 'confirmed' END status, coalesce(b.n, 0) n_evidence
FROM (SELECT DISTINCT src, dst FROM q WHERE od < TIMESTAMP '1998-07-01') a FULL JOIN (SELECT src, dst, count(*) n FROM q WHERE od >= TIMESTAMP '1998-01-01' GROUP BY ALL) b ON a.src = b.src AND a.dst = b.dst""")
add("discover_sequence", lambda s, d: discover.from_sequence(table(s, d, "events"), ["user_id"], ["ts", "event_id"], "event_type").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")), f"{_SL} SELECT source src, destination dst, count(*) n FROM sl WHERE destination IS NOT NULL GROUP BY ALL")
add("discover_copies", lambda s, d: discover.from_copies(table(s, d, "documents")), "WITH x AS (SELECT source src, lead(source) OVER w dst, lead(doc_id) OVER w doc_id FROM documents WHERE text IS NOT NULL WINDOW w AS (PARTITION BY text ORDER BY doc_id)) SELECT * FROM x WHERE dst IS NOT NULL AND src <> dst")
add("discover_containment", lambda s, d: discover.from_containment(table(s, d, "documents"), table(s, d, "benchmark")), "SELECT DISTINCT doc_id, item_id FROM documents d JOIN benchmark b ON contains(d.text, b.text) WHERE b.text <> ''")
add("discover_links", lambda s, d: discover.from_text(table(s, d, "pages").withColumn("host", F.regexp_extract("url", "^[a-z]+://([^/]+)", 1)), "host", "html", 'href="/([^/"]+)').groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")), """SELECT regexp_extract(url, '^[a-z]+://([^/]+)', 1) src, dst, count(*) n FROM (SELECT url, unnest(regexp_extract_all(html, 'href="/([^/"]+)', 1)) dst FROM pages) GROUP BY ALL""")
_MARK = "mark AS (SELECT epoch_ms(max(ts)) - 3600000 AS ms FROM events)"  # the watermark when the stream has come to its end
add("stream_discover", live.stream_discover, f"""WITH {_MARK}, sl AS (SELECT event_type source, ts, lead(event_type) OVER w destination, lead(ts) OVER w later FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id))
SELECT source src, destination dst, count(*) n FROM sl, mark WHERE epoch_us(later) <= 1000 * ms AND later - ts <= INTERVAL 7 DAY GROUP BY ALL""")
add("stream_sessions", live.stream_sessions, f"""WITH {_MARK}, a AS (SELECT user_id, ts, CASE WHEN ts <= lag(ts) OVER w + INTERVAL 2 HOUR THEN 0 ELSE 1 END opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)),
b AS (SELECT user_id, ts, sum(opens) OVER (PARTITION BY user_id ORDER BY ts) k FROM a), c AS (SELECT count(*) n_events, max(ts) + INTERVAL 2 HOUR till FROM b GROUP BY user_id, k)
SELECT n_events, count(*) n_sessions FROM c, mark WHERE epoch_us(till) <= 1000 * ms GROUP BY n_events""")
add("stream_stale", live.stream_stale, f"WITH {_MARK}, e AS (SELECT user_id, event_type, max(epoch_ms(ts)) seen FROM events GROUP BY ALL) SELECT CAST(user_id AS VARCHAR) src, event_type dst, 'stale' status FROM e, mark WHERE seen + 3 * 86400000 < ms")

# --- contrasts ----------------------------------------------------------------------------------------------------------
_reach_sql = "WITH RECURSIVE {pre}, e AS (SELECT DISTINCT src, dst FROM facts), st AS (SELECT dst target, dst system_id FROM e WHERE dst = '{t}' UNION SELECT st.target, e.src FROM st JOIN e ON e.dst = st.system_id) SELECT target, system_id FROM st"
add("base_reach", lambda s, d: baselines.reach(saved(R.ladder(s, d)), ["C7"]), _reach_sql.format(pre=R.SQL_LADDER, t="C7"))
add("base_concept_only", lambda s, d: baselines.trace_concept_only(saved(R.ladder(s, d)), ["C7"]).nodes().select("target", "system_id", "n_combos"), _sql_trace(R.SQL_LADDER.replace("facts AS", "facts0 AS") + ", facts AS (SELECT DISTINCT src, dst, concept FROM facts0)", "'C7'", dims="concept") + _COUNT)
_RAWF = R.SQL_RELAY_MIXED_RAW + ", facts AS (SELECT * FROM raw)"
_flat = lambda s, d: saved(R.relay_mixed(s, d, lower=False))
add("base_flat", lambda s, d: baselines.trace_flat(_flat(s, d), ["S3"]).nodes().select("target", "system_id", "n_combos"), _sql_trace(_RAWF, "'S3'") + _COUNT)
add("base_validate_flat", lambda s, d: baselines.validate_flat(_flat(s, d)), f"WITH {_RAWF}{_VAL} SELECT * FROM val")
add("base_pairwise", lambda s, d: baselines.trace_pairwise(saved(R.exchange(s, d)), ["N3"]), f"""WITH RECURSIVE {R.SQL_EXCHANGE}, fo AS (SELECT DISTINCT a.dst node, a.src nxt, b.src aft FROM facts a JOIN facts b ON b.dst = a.src AND b.concept = a.concept AND b.product = a.product),
st AS (SELECT DISTINCT dst node, src nxt FROM facts WHERE dst = 'N3' UNION SELECT fo.nxt, fo.aft FROM st JOIN fo ON fo.node = st.node AND fo.nxt = st.nxt) SELECT 'N3' target, nxt system_id FROM st UNION SELECT 'N3', 'N3' FROM st""")
add("base_marginal", lambda s, d: baselines.validate_marginal(saved(R.ladder_gap(s, d))), f"""{GAP}{_VAL}, bad AS ({' UNION '.join(f'SELECT system_id FROM (SELECT system_id, {c} FROM sent EXCEPT SELECT system_id, {c} FROM cov)' for c in R.DIMS)})
SELECT system_id, CASE WHEN system_id IN (SELECT system_id FROM bad) THEN 'fail' ELSE 'pass' END status FROM val""")
add("base_naive_counts", lambda s, d: baselines.naive_counts(_events(s, d)), f"{_SL} SELECT (SELECT count(material) FROM sl) material_mentions, (SELECT count(source) + count(destination) FROM sl) step_mentions")
add("base_rigid_levels", lambda s, d: baselines.rigid_levels(table(s, d, "part"), ["p_type", "p_brand"]), "SELECT DISTINCT p_type, p_brand FROM part")


def _contrasts(s: SparkSession, d: str) -> DataFrame:
    net = saved(R.relay_mixed(s, d))
    truth = trace.trace(net, ["S3"]).states
    key = ["target", "system_id"]
    found = {"topology": baselines.reach(net, ["S3"]), "concept_only": baselines.trace_concept_only(net, ["S3"]).states, "flat": baselines.trace_flat(Network(net.dims, facts=net.stored), ["S3"]).states}
    out = None
    for name, rows in found.items():
        row = reports.recall(rows, truth, key, name)
        out = row if out is None else out.unionByName(row)
    return out


def _walk(name: str, facts: str, dims: str) -> str:
    on = "".join(f" AND x.{c} = {name}.{c}" for c in dims.split(", ") if c)
    more, xs = (f", {dims}", "".join(f", x.{c}" for c in dims.split(", "))) if dims else ("", "")
    return f"{name} AS (SELECT 'S3' system_id{more} FROM {facts} WHERE dst = 'S3' UNION SELECT x.src{xs} FROM {name} JOIN {facts} x ON x.dst = {name}.system_id{on})"


def _sql_recall(found: dict[str, str], truth: str) -> str:
    n = "SELECT count(*) FROM"
    return " UNION ALL ".join(f"SELECT '{k}' contrast, ({n} ({q})) n_found, ({n} ({truth})) n_true, ({n} (({q}) INTERSECT ({truth}))) n_both" for k, q in found.items())


_ends_of = lambda name: f"SELECT DISTINCT system_id FROM {name}"
add("trace_recall_vs_contrasts", _contrasts, f"""WITH RECURSIVE {R.SQL_RELAY_MIXED}, e AS (SELECT DISTINCT src, dst FROM facts), co AS (SELECT DISTINCT src, dst, concept FROM facts),
{_walk("w0", "facts", C3)}, {_walk("w1", "e", "")}, {_walk("w2", "co", "concept")}, {_walk("w3", "raw", C3)} """ + _sql_recall({"topology": _ends_of("w1"), "concept_only": _ends_of("w2"), "flat": _ends_of("w3")}, _ends_of("w0")))


def _pairwise_recall(s: SparkSession, d: str) -> DataFrame:
    """What edge-to-edge matching alone finds, against the trace."""
    net = saved(R.exchange(s, d))
    return reports.recall(baselines.trace_pairwise(net, ["N3"]), trace.trace(net, ["N3"]).states, ["target", "system_id"], "pairwise")


add("trace_recall_pairwise", _pairwise_recall, _sql_trace(R.SQL_EXCHANGE, "'N3'", dims="concept, product") + """, fo AS (SELECT DISTINCT a.dst node, a.src nxt, b.src aft FROM facts a JOIN facts b ON b.dst = a.src AND b.concept = a.concept AND b.product = a.product),
pw AS (SELECT DISTINCT dst node, src nxt FROM facts WHERE dst = 'N3' UNION SELECT fo.nxt, fo.aft FROM pw JOIN fo ON fo.node = pw.node AND fo.nxt = pw.nxt) """ + _sql_recall({"pairwise": "SELECT nxt system_id FROM pw UNION SELECT 'N3' FROM pw"}, _ends_of("st")))


def _validation_recall(s: SparkSession, d: str) -> DataFrame:
    """Failing systems by the dimension-wise and the hierarchy-blind check, against the whole check."""
    net, scratch = saved(R.relay_mixed(s, d)), Scratch(s)
    truth = scratch.save(validate.failing(net), "truth")
    marginal = baselines.validate_marginal(net).where("status = 'fail'").select("system_id")
    out = reports.recall(scratch.save(marginal, "marginal"), truth, ["system_id"], "marginal")
    return out.unionByName(reports.recall(scratch.save(validate.failing(Network(net.dims, facts=net.stored)), "flat"), truth, ["system_id"], "flat"))


def _failing(facts: str, dims: str = C3) -> str:
    return f"SELECT DISTINCT system_id FROM (SELECT DISTINCT src system_id, {dims} FROM {facts} WHERE src <> dst EXCEPT SELECT DISTINCT dst, {dims} FROM {facts})"


add("validate_recall_vs_contrasts", _validation_recall, f"{MIX} " + _sql_recall({"marginal": " UNION ".join(_failing("facts", c) for c in R.DIMS), "flat": _failing("raw")}, _failing("facts")))
add("base_recursive_cte", lambda s, d: baselines.trace_recursive_sql(R.ladder(s, d), "C7"), _sql_trace(R.SQL_LADDER, "'C7'") + _COUNT)
add("base_from_documents", lambda s, d: baselines.trace_from_documents(lambda: R.ladder(s, d), ["C7"]), _sql_trace(R.SQL_LADDER, "'C7'") + _COUNT)


def _measures(s: SparkSession, d: str) -> DataFrame:
    """Rounds and frontier rows of the upward trace, by round."""
    r = trace.trace(saved(R.relay(s, d)), ["S3"]).rounds
    return local_table(s, [{"round": k, "frontier_rows": n} for k, n in enumerate(r.frontier)], "round:bigint,frontier_rows:bigint")


add("trace_rounds", _measures)

# --- further measures ---------------------------------------------------------------------------------------------------
add("trace_packed", lambda s, d: trace.trace_packed(saved(R.ladder(s, d)), ["C7"]).groupBy("target", "system_id").agg(F.count(F.lit(1)).alias("n_combos")), _sql_trace(R.SQL_LADDER, "'C7'") + _COUNT)


def _packed_and_back(s: SparkSession, d: str) -> DataFrame:
    small, codec, numbers = trace.packed(R.exchange(s, d))
    return codec.decode(small.combos(), numbers).select("src", "dst", "concept", "product")


add("codec_roundtrip", _packed_and_back, f"WITH {R.SQL_EXCHANGE} SELECT src, dst, concept, product FROM facts")
add("view_isolated", lambda s, d: views.whole(saved(R.paper_shape(s, d))).nodes.where("n_in = 0 and n_out = 0 and not creates").groupBy("node_type").agg(F.count(F.lit(1)).alias("n")), f"WITH {R.SQL_PAPER_SHAPE} SELECT CASE substr(system_id, 1, 1) WHEN 'C' THEN 'report' WHEN 'S' THEN 'external' ELSE 'model' END node_type, count(*) n FROM sys WHERE system_id NOT IN (SELECT src FROM facts UNION SELECT dst FROM facts) GROUP BY 1")
add("discover_share", lambda s, d: _reconciled(s, d).groupBy("status").agg(F.count(F.lit(1)).alias("n")), f"""{_RL} SELECT CASE WHEN a.src IS NULL THEN 'new' WHEN b.src IS NULL THEN 'stale' ELSE 'confirmed' END status, count(*) n
FROM (SELECT DISTINCT src, dst FROM q WHERE od < TIMESTAMP '1998-07-01') a FULL JOIN (SELECT DISTINCT src, dst FROM q WHERE od >= TIMESTAMP '1998-01-01') b ON a.src = b.src AND a.dst = b.dst GROUP BY 1""")
add("trace_path_status", lambda s, d: trace.trace_paths(saved(R.ladder(s, d)), "C7").groupBy("status").agg(F.count(F.lit(1)).alias("n_paths")), f"""{_PATHS}, k AS (SELECT DISTINCT path FROM p), e AS (SELECT DISTINCT src, dst FROM facts),
t AS (SELECT list_append(path, src) path, list_contains(path, src) AND (src <> path[-1] OR (len(path) > 1 AND path[-2] = src)) back FROM k JOIN e ON e.dst = path[-1])
SELECT status, count(*) n_paths FROM (SELECT 'kept' status FROM k UNION ALL SELECT CASE WHEN back THEN 'loop' ELSE 'empty' END FROM t WHERE back OR path NOT IN (SELECT path FROM k)) GROUP BY status""")


def _hll_error(s: SparkSession, d: str) -> DataFrame:
    """Estimated against exact reach, per system, in thousandths of the exact one."""
    net = saved(R.exchange(s, d))
    exact = trace.critical(net, 25, "reach").select("system_id", F.col("value").alias("exact"))
    about = trace.critical(net, 25, "reach_hll").select("system_id", F.col("value").alias("about"))
    return exact.join(about, "system_id").select("system_id", "exact", "about", F.round(1000 * (F.col("about") - F.col("exact")) / F.col("exact")).cast("long").alias("error_per_mille"))


add("critical_reach_error", _hll_error)
add("stream_windows", lambda s, d: live.drained(live.windowed(live.events_stream(s, d).select(F.col("event_type").alias("src"), F.lit("log").alias("dst"), "ts")), "windows").groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_windows")), f"WITH {_MARK} SELECT event_type src, 'log' dst, count(DISTINCT date_trunc('day', ts)) n_windows FROM events, mark WHERE epoch_ms(date_trunc('day', ts) + INTERVAL 1 DAY) <= ms GROUP BY event_type")


def _fusion_rows(s: SparkSession, d: str) -> DataFrame:
    """Queries and fused rows of one query as four, as one plan, as parallel jobs and as serial jobs; bench.py takes the times."""
    net, rows = saved(R.exchange(s, d)), []
    for name, how in FUSIONS.items():
        n = fusion.run(fusion.partition(_pairs(net), "src", 4), ["src", "dst", "n_combos"], **how).count()
        rows.append({"how": name, "queries": 4, "fused_rows": n})
    return local_table(s, rows, "how:string,queries:bigint,fused_rows:bigint")


FUSIONS = {"one_plan": {}, "parallel_jobs": {"single_plan": False}, "serial_jobs": {"single_plan": False, "parallel": False}}
add("fusion_rows", _fusion_rows, f"WITH {R.SQL_EXCHANGE} SELECT how, CAST(4 AS BIGINT) queries, (SELECT count(*) FROM (SELECT DISTINCT src, dst FROM facts)) fused_rows FROM (VALUES ('one_plan'), ('parallel_jobs'), ('serial_jobs')) t(how)")


def _delay(s: SparkSession, d: str) -> DataFrame:
    rows = R._relay(R.lines(s, d), F.col("p_type"))
    rows = Scratch(s).save(rows.select("src", "dst", "o_orderdate"), "relay", release=False)
    return discover.detection_delay(rows.where("o_orderdate < timestamp_ntz'1998-07-01'"), rows.where("o_orderdate >= timestamp_ntz'1998-01-01'"), "o_orderdate", "1998-07-01")


add("discover_delay", _delay, f"""{_RL}, n AS (SELECT src, dst, min(od) od FROM q WHERE od >= TIMESTAMP '1998-01-01' AND (src, dst) NOT IN (SELECT src, dst FROM q WHERE od < TIMESTAMP '1998-07-01') GROUP BY ALL)
SELECT count(*) n_new, min(x) least_days, max(x) most_days, CAST(sum(x) AS BIGINT) sum_days FROM (SELECT date_diff('day', DATE '1998-07-01', CAST(od AS DATE)) x FROM n)""")
_SKEW = "SELECT '{k}' AS key, count(*) n_keys, CAST(coalesce(sum(n), 0) AS BIGINT) n_rows, max(n) largest, quantile_disc(n, 0.5) median FROM (SELECT count(*) n FROM facts GROUP BY {k})"


def _skews(s: SparkSession, d: str) -> DataFrame:
    """Why a trace joins on system and combination: rows a key with and without the combination."""
    facts, out = saved(R.ladder(s, d)).combos(), None
    for keys in (["dst"], ["dst", *R.DIMS]):
        row = reports.skew(facts, keys).select(F.lit(", ".join(keys)).alias("key"), "*")
        out = row if out is None else out.unionByName(row)
    return out


add("partition_skew", _skews, f"{L} {_SKEW.format(k='dst')} UNION ALL {_SKEW.format(k='dst, ' + C3)}")


# --- sources of three kinds ---------------------------------------------------------------------------------------------
def _systems_read(s: SparkSession, d: str) -> DataFrame:
    rows = table(s, d, "supplier").join(table(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"))
    rows = rows.select(F.concat(F.lit(" S"), "s_suppkey", F.lit(" ")).alias("id"), F.col("s_name").alias("label"), F.upper("n_name").alias("kind"))
    return ingest.systems(rows, "id", "label", "kind", types={"nation_3": "database", "nation_7": "report"})


add("ingest_systems", _systems_read, """SELECT 'S' || s_suppkey system_id, trim(s_name) AS name, CASE upper(n_name) WHEN 'NATION_3' THEN 'database' WHEN 'NATION_7' THEN 'report' ELSE upper(n_name) END node_type, CAST(NULL AS VARCHAR) description
FROM supplier JOIN nation ON n_nationkey = s_nationkey""")


def _records(s: SparkSession, d: str) -> Network:
    """Order lines as records of flows, a record a supplier nation, hub and segment, with lists in cells."""
    cell = lambda c: F.concat_ws(" ; ", F.array_sort(F.collect_set(c))).alias(c)
    rows = R.lines(s, d).groupBy("sn", "rh", "c_mktsegment").agg(cell("p_type"), cell("business"))
    made = ingest.flows(rows, "sn", "rh", "p_type", {"business": "business", "product": "c_mktsegment"})
    return Network(R.DIMS, R.elements(s, d), table(s, d, "nation").select(F.concat(F.lit("SN"), "n_nationkey").alias("system_id")), **made)


_REC = f"""WITH {R.SQL_LINES}, {R.SQL_ELEMENTS}, facts AS (SELECT DISTINCT a.sn src, a.rh dst, x.leaf_id concept, b.business, y.leaf_id product FROM (SELECT DISTINCT sn, rh, seg, p_type FROM f) a JOIN (SELECT DISTINCT sn, rh, seg, business FROM f) b ON b.sn = a.sn AND b.rh = a.rh AND b.seg = a.seg
JOIN lf x ON x.dim = 'concept' AND x.element_id = a.p_type JOIN lf y ON y.dim = 'product' AND y.element_id = a.seg)"""
add("ingest_flows", lambda s, d: _records(s, d).combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos"), F.countDistinct("concept").alias("n_concepts")), f"{_REC} SELECT src, dst, count(*) n_combos, count(DISTINCT concept) n_concepts FROM facts GROUP BY ALL")
add("ingest_unknown", lambda s, d: ingest.unknown(_records(s, d)), "SELECT DISTINCT 'system' AS kind, 'RH' || n_regionkey AS id FROM lineitem JOIN supplier ON s_suppkey = l_suppkey JOIN nation ON n_nationkey = s_nationkey")


def _taxonomy_read(s: SparkSession, d: str) -> DataFrame:
    n = table(s, d, "nation").join(table(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    rows = n.select(F.col("n_name").alias("id"), F.concat(F.lit(" "), "r_name").alias("up")).unionByName(n.select(F.col("r_name").alias("id"), F.lit("").alias("up")))
    parents = ingest.taxonomy(rows, "business", element_id="id", parent_id="up")
    return longs(parents.unionByName(ingest.taxonomy(table(s, d, "part"), "concept", ["p_type", "p_brand"])), "rank")


add("ingest_taxonomy", _taxonomy_read, """SELECT DISTINCT 'business' dim, n_name element_id, n_name AS name, CAST(2 AS BIGINT) AS rank, r_name parent_id FROM nation JOIN region ON n_regionkey = r_regionkey UNION SELECT 'business', r_name, r_name, 1, NULL FROM nation JOIN region ON n_regionkey = r_regionkey
UNION SELECT 'concept', p_type, p_type, 1, NULL FROM part UNION SELECT 'concept', p_brand, p_brand, 2, p_type FROM part""")

# --- further forms of the methods ---------------------------------------------------------------------------------------
add("tax_ancestors", lambda s, d: longs(taxonomy.ancestors(R.elements(s, d), "NATION_3").select("element_id", "ancestor_id", "distance"), "distance"), f"{E} SELECT element_id, ancestor_id, CAST(distance AS BIGINT) distance FROM clo WHERE element_id = 'NATION_3' AND distance > 0")
add("tax_children", lambda s, d: taxonomy.children(R.elements(s, d), "AFRICA").select("dim", "element_id"), f"{E} SELECT DISTINCT dim, element_id FROM el WHERE parent_id = 'AFRICA'")
add("flow_elements", lambda s, d: network.flow_elements(_grouped(s, d)).groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n")), f"{GRP} SELECT src, dst, count(*) n FROM (SELECT DISTINCT gc.sn src, gc.rh dst, p_type, business, seg FROM gc JOIN gb ON gb.sn = gc.sn) GROUP BY ALL")
add("filter_treatment", lambda s, d: filtered(saved(_grouped(s, d)), Filter(treatments=["augment"])).combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos")), f"{GRP} SELECT src, dst, count(*) n_combos FROM facts WHERE (src, dst) IN (SELECT sn, rh FROM gc WHERE treatment = 'augment') GROUP BY ALL")
add("filter_nodes", lambda s, d: filtered(R.paper_shape(s, d), Filter(node_types=["report", "external"], name_like="%1")).combos().groupBy("src", "dst").agg(F.count(F.lit(1)).alias("n_combos")), f"WITH {R.SQL_PAPER_SHAPE} SELECT src, dst, count(*) n_combos FROM facts WHERE src LIKE '%1' AND dst LIKE '%1' GROUP BY ALL")
add("view_graph_json", lambda s, d: local_table(s, [{"graph": views.to_graph_json(views.around(saved(R.ladder(s, d)), ["RH1"], "up"))}], "graph:string").select(F.explode(F.from_json("graph", "nodes array<struct<system_id:string>>, edges array<struct<src:string,dst:string,n_combos:bigint>>")["edges"]).alias("e")).select("e.*"), f"{L}, " + _near("SELECT 'RH1' i UNION SELECT src FROM e0 WHERE dst = 'RH1'"))
add("bgp_union", lambda s, d: triples.union(*[triples.match(_inventory(s, d), Match([Pattern("?s", "in", n)], ["s"])) for n in ("NATION_3", "NATION_7")]), f"{_TR} SELECT DISTINCT s FROM tr WHERE p = 'in' AND o IN ('NATION_3', 'NATION_7')")
add("clause_order_view", lambda s, d: triples.join_all(t := _flow_triples(s, d), planner.order_patterns(t, _CLAUSES, "view")).select("c", "a").distinct(), _same)


def _stored_version(s: SparkSession, d: str) -> DataFrame:
    """A version written and read back, traced on the layout for its direction."""
    net, root = R.exchange(s, d), Scratch(s).root
    admin.write_version(net, root)
    return trace.trace(admin.read_version(s, root, net.version, net.dims, "src"), ["N3"], "down").nodes().select("target", "system_id", "n_combos")


add("admin_versions", _stored_version, _sql_trace(R.SQL_EXCHANGE, "'N3'", "down", "concept, product") + _COUNT)
