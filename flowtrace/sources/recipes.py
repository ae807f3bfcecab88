"""Networks built on the given tables, each with its twin in SQL (WITH parts that define ``facts``)."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from flowtrace.operators import taxonomy
from flowtrace.operators.network import Network
from flowtrace.sources.tables import table

DIMS = ("concept", "business", "product")


def lines(spark: SparkSession, d: str) -> DataFrame:
    """One row an order line, with the ids of all its systems and the elements it carries."""
    t = lambda n: table(spark, d, n)
    ns = t("nation").select(F.col("n_nationkey").alias("s_nationkey"), F.col("n_regionkey").alias("s_region"))
    nc = t("nation").select(F.col("n_nationkey").alias("c_nationkey"), F.col("n_name").alias("business"))
    rows = t("lineitem").select("l_orderkey", "l_linenumber", "l_suppkey", "l_partkey", "l_shipdate", "l_returnflag")
    rows = rows.join(t("orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderdate"), F.col("l_orderkey") == F.col("o_orderkey"))
    rows = rows.join(t("customer").select("c_custkey", "c_nationkey", "c_mktsegment"), F.col("o_custkey") == F.col("c_custkey"))
    rows = rows.join(t("supplier").select("s_suppkey", "s_nationkey"), F.col("l_suppkey") == F.col("s_suppkey"))
    rows = rows.join(t("part").select("p_partkey", "p_type", "p_brand", "p_name"), F.col("l_partkey") == F.col("p_partkey"))
    rows = rows.join(ns, "s_nationkey").join(nc, "c_nationkey")
    named = {
        "s": F.concat(F.lit("S"), F.col("s_suppkey")), "sn": F.concat(F.lit("SN"), F.col("s_nationkey")), "rh": F.concat(F.lit("RH"), F.col("s_region")),
        "cn": F.concat(F.lit("CN"), F.col("c_nationkey")), "cc": F.concat(F.lit("C"), F.col("c_custkey")), "ncn": F.concat(F.lit("N"), F.col("c_nationkey")),
        "nsn": F.concat(F.lit("N"), F.col("s_nationkey")), "concept": F.concat_ws("|", "p_type", "p_brand"), "product": F.concat_ws("|", "c_mktsegment", "o_orderpriority"),
        "flag": F.col("l_returnflag"),
    }
    return rows.withColumns(named)


SQL_LINES = """f AS (
  SELECT l.l_orderkey ok, l.l_linenumber ln, l.l_suppkey sk, l.l_partkey pk, l.l_shipdate sd, l.l_returnflag flag, o.o_orderdate od,
    'S' || s.s_suppkey s, 'SN' || s.s_nationkey sn, 'RH' || ns.n_regionkey rh, 'CN' || c.c_nationkey cn, 'C' || c.c_custkey cc,
    'N' || s.s_nationkey nsn, 'N' || c.c_nationkey ncn, p.p_type, p.p_brand, p.p_name, p.p_type || '|' || p.p_brand concept,
    nc.n_name business, c.c_mktsegment seg, c.c_mktsegment || '|' || o.o_orderpriority product
  FROM lineitem l JOIN orders o ON l.l_orderkey = o.o_orderkey JOIN customer c ON o.o_custkey = c.c_custkey
    JOIN supplier s ON l.l_suppkey = s.s_suppkey JOIN part p ON l.l_partkey = p.p_partkey
    JOIN nation ns ON s.s_nationkey = ns.n_nationkey JOIN nation nc ON c.c_nationkey = nc.n_nationkey)"""

_STEPS = (("s", "s"), ("s", "sn"), ("sn", "rh"), ("rh", "cn"), ("cn", "cc"))


def _edges(rows: DataFrame, pairs, dims=DIMS) -> DataFrame:
    """All of a line's edges by one unfolding, so that lines are read and joined once."""
    steps = F.array(*[F.struct(F.col(a).alias("src"), F.col(b).alias("dst")) for a, b in pairs])
    return rows.select(F.explode(steps).alias("e"), *dims).select("e.src", "e.dst", *dims).distinct()


def elements(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part").select("p_type", F.concat_ws("|", "p_type", "p_brand").alias("leaf")).distinct()
    n = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    seg = table(spark, d, "customer").select("c_mktsegment").distinct()
    pri = table(spark, d, "orders").select("o_orderpriority").distinct()
    prod = seg.crossJoin(pri).select("c_mktsegment", F.concat_ws("|", "c_mktsegment", "o_orderpriority").alias("leaf"))  # a few segments by a few priorities
    parts = [taxonomy.from_levels(p, "concept", ["p_type", "leaf"]), taxonomy.from_levels(n, "business", ["r_name", "n_name"]), taxonomy.from_levels(prod, "product", ["c_mktsegment", "leaf"])]
    return taxonomy.build(parts[0].unionByName(parts[1]).unionByName(parts[2]))


SQL_ELEMENTS = """el AS (
  SELECT DISTINCT 'concept' dim, p_type element_id, p_type AS name, 1 AS rank, NULL parent_id FROM part
  UNION SELECT 'concept', p_type || '|' || p_brand, p_type || '|' || p_brand, 2, p_type FROM part
  UNION SELECT 'business', r_name, r_name, 1, NULL FROM region JOIN nation ON n_regionkey = r_regionkey
  UNION SELECT 'business', n_name, n_name, 2, r_name FROM nation JOIN region ON n_regionkey = r_regionkey
  UNION SELECT 'product', c_mktsegment, c_mktsegment, 1, NULL FROM customer
  UNION SELECT 'product', c_mktsegment || '|' || o_orderpriority, c_mktsegment || '|' || o_orderpriority, 2, c_mktsegment FROM (SELECT DISTINCT c_mktsegment FROM customer), (SELECT DISTINCT o_orderpriority FROM orders)),
clo AS (SELECT dim, element_id, element_id ancestor_id, 0 distance FROM el UNION SELECT dim, element_id, parent_id, 1 FROM el WHERE parent_id IS NOT NULL),
lf AS (SELECT c.dim, c.ancestor_id element_id, c.element_id leaf_id FROM clo c WHERE NOT EXISTS (SELECT 1 FROM el e WHERE e.dim = c.dim AND e.parent_id = c.element_id))"""


def ladder(spark: SparkSession, d: str) -> Network:
    return Network(DIMS, elements(spark, d), facts=_edges(lines(spark, d), _STEPS))


def _sql_edges(pairs, dims=DIMS, where: str = "") -> str:
    return "facts AS (" + " UNION ".join(f"SELECT {a} src, {b} dst, {', '.join(dims)} FROM f{where if i < 2 else ''}" for i, (a, b) in enumerate(pairs)) + ")"


SQL_LADDER = f"{SQL_LINES}, {_sql_edges(_STEPS)}"


def ladder_gap(spark: SparkSession, d: str) -> Network:
    rows = lines(spark, d)
    made = _edges(rows.where("flag <> 'N'"), _STEPS[:2]).unionByName(_edges(rows, _STEPS[2:])).distinct()
    return Network(DIMS, elements(spark, d), facts=made)


SQL_LADDER_GAP = f"{SQL_LINES}, {_sql_edges(_STEPS, DIMS, chr(32) + 'WHERE flag <> ' + repr('N'))}"


def exchange(spark: SparkSession, d: str) -> Network:
    rows = lines(spark, d).where("flag = 'R' and l_shipdate < timestamp_ntz'1996-01-01'")
    return Network(("concept", "product"), facts=rows.select(F.col("nsn").alias("src"), F.col("ncn").alias("dst"), "concept", F.col("c_mktsegment").alias("product")).distinct())


SQL_EXCHANGE = f"{SQL_LINES}, facts AS (SELECT DISTINCT nsn src, ncn dst, concept, seg product FROM f WHERE flag = 'R' AND sd < TIMESTAMP '1996-01-01')"


def _relay(rows: DataFrame, concept) -> DataFrame:
    by = Window.partitionBy("l_orderkey").orderBy("l_linenumber", "l_suppkey", "l_partkey", "l_shipdate")
    out = rows.withColumn("next", F.lead("s").over(by)).where("next is not null")
    return out.select(F.col("s").alias("src"), F.col("next").alias("dst"), concept.alias("concept"), "business", F.col("c_mktsegment").alias("product"), "o_orderdate")


def relay(spark: SparkSession, d: str) -> Network:
    return Network(DIMS, facts=_relay(lines(spark, d), F.col("p_type")).select("src", "dst", *DIMS).distinct())


def relay_fine(spark: SparkSession, d: str) -> Network:
    return Network(DIMS, facts=_relay(lines(spark, d), F.col("concept")).select("src", "dst", *DIMS).distinct())


def relay_mixed(spark: SparkSession, d: str, lower: bool = True) -> Network:
    """Flag-R lines carry the coarse concept, others the leaf; product is a segment. ``lower``: they stand for their leaves."""
    concept = F.when(F.col("flag") == "R", F.col("p_type")).otherwise(F.col("concept"))
    facts = _relay(lines(spark, d), concept).select("src", "dst", *DIMS).distinct()
    tx = elements(spark, d)
    return Network(DIMS, tx, stored=facts) if lower else Network(DIMS, tx, facts=facts)


def _sql_relay(concept: str) -> str:
    return f"""{SQL_LINES}, r AS (SELECT *, lead(s) OVER (PARTITION BY ok ORDER BY ln, sk, pk, sd) nxt FROM f),
raw AS (SELECT DISTINCT s src, nxt dst, {concept} concept, business, seg product FROM r WHERE nxt IS NOT NULL)"""


SQL_RELAY = _sql_relay("p_type") + ", facts AS (SELECT * FROM raw)"
SQL_RELAY_FINE = _sql_relay("concept") + ", facts AS (SELECT * FROM raw)"
SQL_RELAY_MIXED_RAW = _sql_relay("CASE WHEN flag = 'R' THEN p_type ELSE concept END") + f", {SQL_ELEMENTS}"
SQL_RELAY_MIXED = SQL_RELAY_MIXED_RAW + """, facts AS (SELECT DISTINCT src, dst, a.leaf_id concept, b.leaf_id business, c.leaf_id product FROM raw
  JOIN lf a ON a.dim = 'concept' AND a.element_id = raw.concept JOIN lf b ON b.dim = 'business' AND b.element_id = raw.business JOIN lf c ON c.dim = 'product' AND c.element_id = raw.product)"""


def paper_shape(spark: SparkSession, d: str) -> Network:
    """Customers, suppliers and 600 parts as systems; the first 1,047 (customer, supplier) pairs as flows, concepts at rank 1."""
    rows = lines(spark, d)
    pairs = rows.select("c_custkey", "s_suppkey").distinct().orderBy("c_custkey", "s_suppkey").limit(1047)
    facts = rows.join(pairs, ["c_custkey", "s_suppkey"], "left_semi").select(F.col("s").alias("src"), F.col("cc").alias("dst"), F.col("p_type").alias("concept"), "business", "product").distinct()
    typed = lambda t, key, letter, kind: table(spark, d, t).select(F.concat(F.lit(letter), F.col(key)).alias("system_id"), F.concat(F.lit(letter), F.col(key)).alias("name"), F.lit(kind).alias("node_type"))
    parts = table(spark, d, "part").orderBy("p_partkey").limit(600).select(F.concat(F.lit("P"), F.col("p_partkey")).alias("system_id"), F.concat(F.lit("P"), F.col("p_partkey")).alias("name"), F.lit("model").alias("node_type"))
    systems = typed("customer", "c_custkey", "C", "report").unionByName(typed("supplier", "s_suppkey", "S", "external")).unionByName(parts)
    return Network(DIMS, elements(spark, d), systems, facts=facts)


SQL_PAPER_SHAPE = f"""{SQL_LINES}, pp AS (SELECT DISTINCT CAST(substr(cc, 2) AS BIGINT) a, CAST(substr(s, 2) AS BIGINT) b, cc, s FROM f ORDER BY a, b LIMIT 1047),
facts AS (SELECT DISTINCT f.s src, f.cc dst, f.p_type concept, business, product FROM f JOIN pp ON pp.cc = f.cc AND pp.s = f.s),
sys AS (SELECT 'C' || c_custkey system_id FROM customer UNION ALL SELECT 'S' || s_suppkey FROM supplier UNION ALL SELECT 'P' || p_partkey FROM (SELECT p_partkey FROM part ORDER BY p_partkey LIMIT 600))"""


def copies(spark: SparkSession, d: str, missing: str = "all") -> Network:
    """Sources that hand texts on; dims lang and quality, the latter missing where a text has no label."""
    from flowtrace.operators.discover import from_copies

    docs = table(spark, d, "documents")
    hand = from_copies(docs).join(docs.select("doc_id", "lang"), "doc_id").join(table(spark, d, "labels").select("doc_id", F.concat(F.lit("q"), "quality").alias("quality")), "doc_id", "left")
    quality = [F.lit("q0"), F.lit("q1")]
    q = F.explode(F.when(F.col("quality").isNull(), F.array(*quality)).otherwise(F.array("quality"))) if missing == "all" else F.coalesce("quality", F.lit("∅:quality"))
    return Network(("lang", "quality"), facts=hand.select("src", "dst", "lang", q.alias("quality")).distinct())


def _sql_copies(quality: str, join: str) -> str:
    return f"""cp AS (SELECT source src, lead(source) OVER (PARTITION BY text ORDER BY doc_id) dst, lead(doc_id) OVER (PARTITION BY text ORDER BY doc_id) doc_id FROM documents WHERE text IS NOT NULL),
facts AS (SELECT DISTINCT cp.src, cp.dst, d.lang, {quality} quality FROM cp JOIN documents d ON d.doc_id = cp.doc_id LEFT JOIN labels l ON l.doc_id = cp.doc_id{join} WHERE cp.dst IS NOT NULL AND cp.src <> cp.dst)"""


SQL_COPIES_ALL = _sql_copies("coalesce('q' || l.quality, v.q)", " JOIN (SELECT 'q0' q UNION ALL SELECT 'q1') v ON l.quality IS NULL OR v.q = 'q' || l.quality")
SQL_COPIES_NONE = _sql_copies("coalesce('q' || l.quality, '∅:quality')", "")
