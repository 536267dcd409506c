"""Queries of the translation stage, cells, measures and label statistics."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lingsum.functions import intent as I
from lingsum.functions import vocabulary as V
from lingsum.operators import translate as T
from lingsum.queries import views as v
from lingsum.queries.registry import query
from lingsum.queries.views import BALANCE, CB, CB_SQL, CBR_SQL, CP_SQL, STAR_SQL, bk_sql, degree_sql, grade_sql, t

r6 = lambda c: F.round(c, 6)


def cb_candidates(s: SparkSession, sf: str, **options) -> DataFrame:
    return T.labels(T.candidates(T.cook(v.cb(s, sf), CB, **options), CB), CB)


@query("fn_membership", f"WITH {CB_SQL} SELECT c_custkey, label, round(degree, 6) AS degree FROM cb")
def fn_membership(s, sf):
    d = cb_candidates(s, sf)
    return d.select("c_custkey", F.col("balance").alias("label"), r6("d_balance").alias("degree"))


@query("cook_fuzzy_nominal", """WITH m(raw, label, degree) AS (VALUES ('1-URGENT','pressing',1.0::DOUBLE),('2-HIGH','pressing',0.7),('2-HIGH','normal',0.3),('3-MEDIUM','normal',1.0),('4-NOT SPECIFIED','normal',0.5),('4-NOT SPECIFIED','relaxed',0.5),('5-LOW','relaxed',1.0))
SELECT o_orderkey, label, degree FROM orders JOIN m ON o_orderpriority = raw""")
def cook_fuzzy_nominal(s, sf):
    bk = {"priority": v.PRIORITY}
    d = T.candidates(T.cook(t(s, sf, "orders").selectExpr("o_orderkey", "o_orderpriority as priority"), bk), bk)
    return T.labels(d, bk).select("o_orderkey", F.col("priority").alias("label"), F.col("d_priority").alias("degree"))


@query("cook_crisp", "SELECT c_custkey, CASE WHEN c_acctbal <= 0 THEN 'overdrawn' WHEN c_acctbal <= 2000 THEN 'low' WHEN c_acctbal <= 5000 THEN 'moderate' WHEN c_acctbal <= 8000 THEN 'comfortable' ELSE 'wealthy' END AS label FROM customer")
def cook_crisp(s, sf):
    bk = {"balance": BALANCE.crisp()}
    return T.labels(T.candidates(T.cook(v.cb(s, sf), bk), bk), bk).select("c_custkey", F.col("balance").alias("label"))


@query("cook_identity", "SELECT p_brand AS label, CAST(row_number() OVER (ORDER BY p_brand) - 1 AS INTEGER) AS position, n FROM (SELECT p_brand, count(*) AS n FROM part GROUP BY 1)")
def cook_identity(s, sf):
    p = t(s, sf, "part")
    bk = T.identity_vocabulary(p, ["p_brand"])
    c = T.cells_from_cooked(p, bk)
    return T.labels(c.withColumn("position", F.col("p_p_brand")), bk).select(F.col("p_brand").alias("label"), "position", F.col("n_cand").alias("n"))


def faulty(s, sf):
    bad = F.when(F.col("c_custkey") % 37 == 0, None).when(F.col("c_custkey") % 53 == 0, 1e9).otherwise(F.col("balance"))
    return v.cb(s, sf).withColumn("balance", bad)


FAULT = "(SELECT c_custkey, CASE WHEN c_custkey % 37 = 0 THEN NULL WHEN c_custkey % 53 = 0 THEN 1e9 ELSE c_acctbal END AS x FROM customer)"


@query("filter_null_policy", f"""WITH {bk_sql(BALANCE, 'bk')}, f AS {FAULT}
SELECT 'drop' AS policy, k.label, count(*) AS n FROM f, bk k WHERE {degree_sql('x')} > 0 GROUP BY 2
UNION ALL SELECT 'vague', k.label, count(*) FROM f, bk k WHERE x IS NULL OR {degree_sql('x')} > 0 GROUP BY 2
UNION ALL SELECT 'unknown', label, count(*) FROM (SELECT k.label FROM f, bk k WHERE {degree_sql('x')} > 0 UNION ALL SELECT 'unknown' FROM f WHERE x IS NULL) GROUP BY 2""")
def filter_null_policy(s, sf):
    bk, out = {"balance": BALANCE}, None
    for policy in ("drop", "vague", "unknown"):
        d = T.labels(T.candidates(T.cook(faulty(s, sf), bk, null_policy=policy), bk), bk)
        d = d.groupBy(F.lit(policy).alias("policy"), F.col("balance").alias("label")).agg(F.count("*").alias("n"))
        out = d if out is None else out.unionByName(d)
    return out


@query("filter_incoherent", f"""WITH {bk_sql(BALANCE, 'bk')}, f AS {FAULT}
SELECT label, count(*) AS n FROM (SELECT k.label FROM f, bk k WHERE x <= 10000 AND x >= -1000 AND {degree_sql('x')} > 0
UNION ALL SELECT 'unknown' FROM f WHERE x IS NULL UNION ALL SELECT 'incoherent' FROM f WHERE x > 10000 OR x < -1000) GROUP BY 1""")
def filter_incoherent(s, sf):
    bk = {"balance": V.Variable("balance", BALANCE.terms, -1000.0, 10000.0)}
    d = T.labels(T.candidates(T.cook(faulty(s, sf), bk, null_policy="unknown", check_range=True), bk), bk)
    return d.groupBy(F.col("balance").alias("label")).agg(F.count("*").alias("n"))


@query("m_candidates", f"WITH {CB_SQL} SELECT c_custkey, segment, label, round(degree, 6) AS share FROM cb")
def m_candidates(s, sf):
    return cb_candidates(s, sf).select("c_custkey", "segment", F.col("balance").alias("label"), r6("share").alias("share"))


@query("m_candidates_multi", f"WITH {CP_SQL} SELECT c_custkey, balance, orders, spend, mean_order, round(share, 6) AS share FROM cp")
def m_candidates_multi(s, sf):
    bk = v.cp_bk(s, sf)
    d = T.labels(T.candidates(T.cook(v.cp(s, sf).select("c_custkey", *bk), bk), bk), bk)
    return d.select("c_custkey", "balance", "orders", "spend", "mean_order", r6("share").alias("share"))


@query("m_alpha_cut", f"WITH {CB_SQL} SELECT label, count(*) AS n FROM cb WHERE degree >= 0.5 GROUP BY 1")
def m_alpha_cut(s, sf):
    return cb_candidates(s, sf, alpha=0.5).groupBy(F.col("balance").alias("label")).agg(F.count("*").alias("n"))


@query("m_top1", f"WITH {CB_SQL} SELECT label, count(*) AS n FROM (SELECT c_custkey, arg_max(label, degree - pos * 1e-12) AS label FROM cb GROUP BY 1) GROUP BY 1")
def m_top1(s, sf):
    return cb_candidates(s, sf, top1=True).groupBy(F.col("balance").alias("label")).agg(F.count("*").alias("n"))


@query("agg_quantile_bk", "SELECT 'o_totalprice' AS attr, quantile_cont(o_totalprice, 0.25) AS q1, quantile_cont(o_totalprice, 0.5) AS q2, quantile_cont(o_totalprice, 0.75) AS q3 FROM orders UNION ALL SELECT 'l_quantity', quantile_cont(l_quantity, 0.25), quantile_cont(l_quantity, 0.5), quantile_cont(l_quantity, 0.75) FROM lineitem")
def agg_quantile_bk(s, sf):
    row = lambda d, c: d.agg(F.lit(c).alias("attr"), *[F.percentile(c, q).alias(f"q{i}") for i, q in enumerate((0.25, 0.5, 0.75), 1)])
    return row(t(s, sf, "orders"), "o_totalprice").union(row(t(s, sf, "lineitem"), "l_quantity"))


@query("m_bk_from_quantiles")
def m_bk_from_quantiles(s, sf):
    var = V.from_quantiles(t(s, sf, "orders"), "o_totalprice", 4)
    return s.createDataFrame([(x.label, x.a, x.b, x.c, x.d) for x in var.terms], "label string, a double, b double, c double, d double")


@query("bk_validate", f"""WITH {bk_sql(BALANCE, 'bk')} SELECT 'balance' AS attr, min(c_acctbal) AS low, max(c_acctbal) AS high, round(max(dev), 6) AS deviation
FROM (SELECT c_custkey, c_acctbal, abs(sum({degree_sql('c_acctbal')}) - 1) AS dev FROM customer, bk k GROUP BY 1, 2)""")
def bk_validate(s, sf):
    assert not V.validate({"balance": BALANCE}, v.cb(s, sf))
    dev = F.abs(sum((V.membership(F.col("balance"), x) for x in BALANCE.terms), F.lit(0.0)) - 1)
    return v.cb(s, sf).agg(F.lit("balance").alias("attr"), F.min("balance").alias("low"), F.max("balance").alias("high"), r6(F.max(dev)).alias("deviation"))


COARSE = {"overdrawn": "poor", "low": "poor", "comfortable": "rich", "wealthy": "rich"}
COARSE_SQL = grade_sql("customer", "c_custkey, c_mktsegment AS segment", "c_acctbal", BALANCE.coarsen(COARSE), "cc")


@query("bk_coarse", f"WITH {COARSE_SQL} SELECT segment, label, count(*) AS n_cand, round(sum(degree), 6) AS weight FROM cc GROUP BY 1, 2")
def bk_coarse(s, sf):
    bk = {"segment": v.SEGMENT, "balance": BALANCE.coarsen(COARSE)}
    return T.labels(T.cells_of(v.cb(s, sf), bk), bk).select("segment", F.col("balance").alias("label"), "n_cand", r6("weight").alias("weight"))


@query("agg_cells", f"WITH {CB_SQL} SELECT segment, label, count(*) AS n_cand, round(sum(degree), 6) AS weight, round(max(degree), 6) AS gmax FROM cb GROUP BY 1, 2")
def agg_cells(s, sf):
    c = T.labels(T.cells_of(v.cb(s, sf), CB), CB)
    return c.select("segment", F.col("balance").alias("label"), "n_cand", r6("weight").alias("weight"), r6(F.col("gmax")[1]).alias("gmax"))


W1_GROUP = f"WITH {STAR_SQL} SELECT p_type, segment, priority, region, CAST(disc AS VARCHAR) AS disc, CAST(line AS VARCHAR) AS line, count(*) AS weight FROM w1 GROUP BY ALL"


@query("agg_cells_w1", W1_GROUP)
def agg_cells_w1(s, sf):
    bk = v.w1_bk(s, sf)
    return T.labels(T.cells_from_cooked(v.w1(s, sf), bk), bk).select(*bk, F.col("n_cand").alias("weight"))


@query("agg_cells_w1b", f"WITH {STAR_SQL}, b AS (SELECT s.p_type, s.c_mktsegment, s.o_orderpriority, s.r_name, CAST(round(l_discount*100) AS INTEGER) AS disc, l_linenumber, r2.r_name AS sup, CAST(round(l_tax*100) AS INTEGER) AS tax, floor((l_quantity-1)/5) AS q, floor(l_extendedprice/10500) AS p, year(l_shipdate) AS y FROM star s JOIN supplier ON l_suppkey = s_suppkey JOIN nation n2 ON s_nationkey = n2.n_nationkey JOIN region r2 ON n2.n_regionkey = r2.r_regionkey) SELECT count(*) AS cells, CAST(sum(w) AS BIGINT) AS rows FROM (SELECT count(*) AS w FROM b GROUP BY p_type, c_mktsegment, o_orderpriority, r_name, disc, l_linenumber, sup, tax, q, p, y)")
def agg_cells_w1b(s, sf):
    sup = t(s, sf, "supplier").join(F.broadcast(t(s, sf, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(s, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", F.col("r_name").alias("sup"))
    d = v.star(s, sf).join(sup, F.col("l_suppkey") == F.col("s_suppkey"))
    keys = ["p_type", "segment", "o_orderpriority", "region", F.round(F.col("l_discount") * 100), "l_linenumber", "sup", F.round(F.col("l_tax") * 100), F.floor((F.col("l_quantity") - 1) / 5), F.floor(F.col("l_extendedprice") / 10500), F.year("l_shipdate")]
    return d.groupBy(*keys).count().agg(F.count("*").alias("cells"), F.sum("count").alias("rows"))


@query("agg_cells_w1c", f"WITH {STAR_SQL} SELECT p_type, segment, priority, count(*) AS n FROM w1 GROUP BY ALL")
def agg_cells_w1c(s, sf):
    return v.w1(s, sf).groupBy("p_type", "segment", "priority").agg(F.count("*").alias("n"))


@query("agg_signatures", f"""WITH {CP_SQL}, s AS (SELECT p.c_custkey, region, segment,
(SELECT string_agg(label, ',' ORDER BY pos) FROM g_balance g WHERE g.c_custkey = p.c_custkey) AS balance, (SELECT string_agg(label, ',' ORDER BY pos) FROM g_orders g WHERE g.c_custkey = p.c_custkey) AS orders,
(SELECT string_agg(label, ',' ORDER BY pos) FROM g_spend g WHERE g.c_custkey = p.c_custkey) AS spend, (SELECT string_agg(label, ',' ORDER BY pos) FROM g_mean_order g WHERE g.c_custkey = p.c_custkey) AS mean_order FROM profile p)
SELECT region, segment, balance, orders, spend, mean_order, count(*) AS n_rows FROM s GROUP BY ALL""")
def agg_signatures(s, sf):
    bk = v.cp_bk(s, sf)
    sig = T.signatures(T.cook(v.cp(s, sf), bk), bk)
    return sig.select(*[F.array_join(I.decode(F.col(f"s_{a}"), x.labels), ",").alias(a) for a, x in bk.items()], "n_rows")


@query("agg_intent_bits", f"WITH {CBR_SQL} SELECT region, CAST(bit_or(1 << pos) AS BIGINT) AS balance_bits FROM cbr GROUP BY 1")
def agg_intent_bits(s, sf):
    bk = {"balance": BALANCE}
    d = T.with_masks(T.candidates(T.cook(v.cbr(s, sf), bk), bk), bk)
    return d.groupBy("region").agg(F.bit_or(F.col("masks")[0]).alias("balance_bits"))


FLAT = f"WITH {CB_SQL}, f AS (SELECT 'segment' AS attr, segment AS label, 1.0 AS degree, degree AS share, c_custkey FROM cb UNION ALL SELECT 'balance', label, degree, degree, c_custkey FROM cb)"


def measures(s, sf, **how):
    return T.label_measures(T.cells_of(v.cb(s, sf), CB), CB, **how)


@query("agg_label_satisfaction", f"{FLAT} SELECT attr, label, round(max(degree), 6) AS degree FROM f GROUP BY 1, 2")
def agg_label_satisfaction(s, sf):
    return measures(s, sf).select("attr", "label", r6("satisfaction").alias("degree"))


@query("agg_label_satisfaction_mean", f"{FLAT} SELECT attr, label, round(avg(degree), 6) AS degree FROM f GROUP BY 1, 2")
def agg_label_satisfaction_mean(s, sf):
    return measures(s, sf, grade="mean").select("attr", "label", r6("satisfaction").alias("degree"))


@query("agg_label_support", f"{FLAT} SELECT attr, label, round(sum(share), 6) AS support FROM f GROUP BY 1, 2")
def agg_label_support(s, sf):
    return measures(s, sf).select("attr", "label", r6("support").alias("support"))


@query("agg_label_support_cand", f"{FLAT} SELECT attr, label, CAST(count(*) AS DOUBLE) AS support FROM f GROUP BY 1, 2")
def agg_label_support_cand(s, sf):
    return measures(s, sf, support="candidates").select("attr", "label", "support")


@query("agg_label_support_rows", f"{FLAT} SELECT attr, label, count(DISTINCT c_custkey) AS support FROM f GROUP BY 1, 2")
def agg_label_support_rows(s, sf):
    sig = T.signatures(T.cook(v.cb(s, sf), CB), CB)
    flat = F.flatten(F.array(*[F.transform(I.decode(F.col(f"s_{a}"), x.labels), _named(a)) for a, x in CB.items()]))
    return sig.select("n_rows", F.explode(flat).alias("x")).groupBy("x.attr", "x.label").agg(F.sum("n_rows").alias("support"))


def _named(attr):
    return lambda x: F.struct(F.lit(attr).alias("attr"), x.alias("label"))


@query("m_subsumes", f"WITH {CBR_SQL}, r AS (SELECT nation, bit_or(1 << pos) AS m, bit_or(CASE segment WHEN 'AUTOMOBILE' THEN 1 WHEN 'BUILDING' THEN 2 WHEN 'FURNITURE' THEN 4 WHEN 'HOUSEHOLD' THEN 8 ELSE 16 END) AS g FROM cbr GROUP BY 1) SELECT a.nation AS first, b.nation AS second, ((b.m & ~a.m) = 0 AND (b.g & ~a.g) = 0) AS contains FROM r a JOIN r b ON a.nation <> b.nation")
def m_subsumes(s, sf):
    d = T.with_masks(T.candidates(T.cook(v.cbr(s, sf), CB), CB), CB)
    g = d.groupBy("nation").agg(I.collect_masks("masks", 2).alias("intent"))
    a, b = g.select(F.col("nation").alias("first"), F.col("intent").alias("i")), g.select(F.col("nation").alias("second"), F.col("intent").alias("j"))
    return a.join(b, F.col("first") != F.col("second")).select("first", "second", I.subsumes(F.col("i"), F.col("j"), 2).alias("contains"))


BANDS_SQL = f"WITH {CBR_SQL}, every AS (SELECT nation || '/' || CAST(CAST(floor(c_acctbal / 1000) AS INTEGER) AS VARCHAR) AS region, segment, pos, degree FROM cbr JOIN customer USING (c_custkey)), z AS (SELECT region, bit_or(1 << pos) AS m, bit_or(CASE segment WHEN 'AUTOMOBILE' THEN 1 WHEN 'BUILDING' THEN 2 WHEN 'FURNITURE' THEN 4 WHEN 'HOUSEHOLD' THEN 8 ELSE 16 END) AS g FROM every GROUP BY 1)"


def banded(s, sf):
    """Nation and balance band over all customers, a fixed partition to measure: label sets differ at every scale."""
    band = F.concat_ws("/", "nation", F.floor(F.col("balance") / 1000).cast("int").cast("string"))
    d = T.with_masks(T.candidates(T.cook(v.cbr(s, sf).withColumn("nation", band), CB), CB), CB)
    return d.groupBy(F.col("nation").alias("region")).agg(I.collect_masks("masks", 2).alias("intent"), F.sum("share").alias("weight"))


@query("m_sigma", f"{BANDS_SQL} SELECT region, round(((5 - bit_count(m)) / 4.0 + (5 - bit_count(g)) / 4.0) / 2.0, 6) AS sigma FROM z")
def m_sigma(s, sf):
    return banded(s, sf).select("region", r6(I.sigma(F.col("intent"), [5, 5])).alias("sigma"))


PAIR = "FROM z a JOIN z b ON a.region < b.region"


def _pairs(s, sf, kind):
    g = banded(s, sf)
    a, b = g.select(F.col("region").alias("first"), F.col("intent").alias("i")), g.select(F.col("region").alias("second"), F.col("intent").alias("j"))
    return a.join(b, F.col("first") < F.col("second")).select("first", "second", r6(I.dissimilarity(F.col("i"), F.col("j"), 2, kind)).alias("d"))


def _pair_sql(f):
    return f"{BANDS_SQL} SELECT a.region AS first, b.region AS second, round((({f('m')}) + ({f('g')})) / 2.0, 6) AS d {PAIR}"


query("m_dissim_jaccard", _pair_sql(lambda c: f"1 - bit_count(a.{c} & b.{c}) / CAST(bit_count(a.{c} | b.{c}) AS DOUBLE)"))(lambda s, sf: _pairs(s, sf, "jaccard"))
query("m_dissim_dice", _pair_sql(lambda c: f"1 - 2.0 * bit_count(a.{c} & b.{c}) / (CAST(bit_count(a.{c}) AS DOUBLE) + bit_count(b.{c}))"))(lambda s, sf: _pairs(s, sf, "dice"))
query("m_dissim_overlap", _pair_sql(lambda c: f"1 - bit_count(a.{c} & b.{c}) / CAST(least(bit_count(a.{c}), bit_count(b.{c})) AS DOUBLE)"))(lambda s, sf: _pairs(s, sf, "overlap"))
query("join_cross_siblings", _pair_sql(lambda c: f"1 - bit_count(a.{c} & b.{c}) / CAST(bit_count(a.{c} | b.{c}) AS DOUBLE)"))(lambda s, sf: _pairs(s, sf, "jaccard"))


def _graded(s, sf, column):
    bk = {"balance": BALANCE}
    d = T.labels(T.candidates(T.cook(v.cbr(s, sf), bk), bk), bk)
    value = F.max("d_balance") if column == "graded" else F.sum("share")
    m = d.groupBy("region", "balance").agg(value.alias("x")).groupBy("region").agg(F.map_from_entries(F.collect_list(F.struct("balance", "x"))).alias("m"))
    a, b = m.select(F.col("region").alias("first"), F.col("m").alias("i")), m.select(F.col("region").alias("second"), F.col("m").alias("j"))
    return a.join(b, F.col("first") < F.col("second")).select("first", "second", F.round(I.graded_dissimilarity(F.col("i"), F.col("j")), 6).alias("d"))


def _graded_sql(value):
    return f"WITH {CBR_SQL}, z AS (SELECT region, label, {value} AS x FROM cbr GROUP BY 1, 2), l AS (SELECT DISTINCT label FROM z), r AS (SELECT DISTINCT region FROM z), f AS (SELECT r.region, l.label, coalesce(x, 0) AS x FROM r CROSS JOIN l LEFT JOIN z ON z.region = r.region AND z.label = l.label) SELECT a.region AS first, b.region AS second, round(1 - sum(least(a.x, b.x)) / sum(greatest(a.x, b.x)), 6) AS d FROM f a JOIN f b ON a.label = b.label AND a.region < b.region GROUP BY 1, 2"


query("m_dissim_graded", _graded_sql("max(degree)"))(lambda s, sf: _graded(s, sf, "graded"))
query("m_dissim_support", _graded_sql("sum(degree)"))(lambda s, sf: _graded(s, sf, "support"))


@query("m_partition_quality", f"""{BANDS_SQL}, t AS (SELECT avg(((5 - bit_count(m)) / 4.0 + (5 - bit_count(g)) / 4.0) / 2.0) AS t FROM z),
c AS (SELECT avg((1 - bit_count(a.m & b.m) / CAST(bit_count(a.m | b.m) AS DOUBLE) + 1 - bit_count(a.g & b.g) / CAST(bit_count(a.g | b.g) AS DOUBLE)) / 2.0) AS c {PAIR})
SELECT round(t, 6) AS typicality, round(c, 6) AS contrast, round(0.5 * t + 0.5 * c, 6) AS q_mean, round(t * c, 6) AS q_product, round(least(t, c), 6) AS q_min, round(2 * t * c / (t + c), 6) AS q_harmonic FROM t, c""")
def m_partition_quality(s, sf):
    g = banded(s, sf)
    tt = g.agg(F.avg(I.sigma(F.col("intent"), [5, 5])).alias("t"))
    a, b = g.select(F.col("region").alias("x"), F.col("intent").alias("i")), g.select(F.col("region").alias("y"), F.col("intent").alias("j"))
    c = a.join(b, F.col("x") < F.col("y")).agg(F.avg(I.dissimilarity(F.col("i"), F.col("j"), 2)).alias("c"))
    q = lambda how: r6(I.aggregate_quality(F.col("t"), F.col("c"), how)).alias(f"q_{how}")
    return tt.crossJoin(c).select(r6("t").alias("typicality"), r6("c").alias("contrast"), q("mean"), q("product"), q("min"), q("harmonic"))


@query("m_typicality_weighted", f"""{BANDS_SQL}, w AS (SELECT region, sum(degree) AS w FROM every GROUP BY 1)
SELECT round(sum(w * ((5 - bit_count(m)) / 4.0 + (5 - bit_count(g)) / 4.0) / 2.0) / sum(w), 6) AS typicality FROM z JOIN w USING (region)""")
def m_typicality_weighted(s, sf):
    sig = I.sigma(F.col("intent"), [5, 5])
    return banded(s, sf).agg(r6(F.sum(F.col("weight") * sig) / F.sum("weight")).alias("typicality"))


@query("m_category_utility", f"""WITH {CBR_SQL}, n AS (SELECT sum(degree) AS n, count(DISTINCT region) AS k FROM cbr),
w AS (SELECT region, sum(degree) AS w FROM cbr GROUP BY 1),
p AS (SELECT region, label, sum(degree) AS x FROM cbr GROUP BY 1, 2), q AS (SELECT label, sum(degree) AS x FROM cbr GROUP BY 1)
SELECT round((SELECT sum(w.w / n.n * pp) FROM (SELECT p.region, sum(p.x * p.x / (w.w * w.w)) AS pp FROM p JOIN w USING (region) GROUP BY 1) JOIN w USING (region), n) / any_value(k) - sum(q.x * q.x / (n.n * n.n)) / any_value(k), 6) AS utility FROM q, n""")
def m_category_utility(s, sf):
    bk = {"balance": BALANCE}
    p = T.candidates(T.cook(v.cbr(s, sf), bk), bk).groupBy("region", "p_balance").agg(F.sum("share").alias("x"))
    by = p.groupBy("region").agg(F.sum("x").alias("w"), F.sum(F.col("x") * F.col("x")).alias("xx")).withColumn("part", F.col("xx") / F.col("w"))
    inside = by.agg((F.sum("part") / F.sum("w")).alias("inside"), F.count("*").alias("k"), F.sum("w").alias("n"))
    whole = p.groupBy("p_balance").agg(F.sum("x").alias("x")).agg(F.sum(F.col("x") * F.col("x")).alias("xx"))
    return inside.crossJoin(whole).select(r6((F.col("inside") - F.col("xx") / (F.col("n") * F.col("n"))) / F.col("k")).alias("utility"))


CURVE = f"WITH {STAR_SQL}, f AS (SELECT min(pos) AS p FROM w1 GROUP BY p_type, segment, priority, region, disc, line), b AS (SELECT CAST(p // 10000 AS BIGINT) AS bucket, count(*) AS new_cells FROM f GROUP BY 1)"


@query("win_leaf_curve", f"{CURVE} SELECT bucket, new_cells, CAST(sum(new_cells) OVER (ORDER BY bucket) AS BIGINT) AS total_cells FROM b")
def win_leaf_curve(s, sf):
    bk = v.w1_bk(s, sf)
    d = v.w1(s, sf, numbered=True)
    return T.leaf_curve(d.select("pos", *[x.position(F.col(a)).alias(f"p_{a}") for a, x in bk.items()]), bk, "pos", 10_000)


@query("m_learning_share", f"{CURVE}, n AS (SELECT CAST(pos // 10000 AS BIGINT) AS bucket, count(*) AS rows FROM w1 GROUP BY 1) SELECT bucket, round(coalesce(new_cells, 0) / CAST(rows AS DOUBLE), 6) AS learning FROM n LEFT JOIN b USING (bucket)")
def m_learning_share(s, sf):
    d = v.w1(s, sf, numbered=True)
    first = d.groupBy(*v.W1).agg(F.min("pos").alias("pos")).groupBy(F.floor(F.col("pos") / 10_000).alias("bucket")).agg(F.count("*").alias("new"))
    rows = d.groupBy(F.floor(F.col("pos") / 10_000).alias("bucket")).agg(F.count("*").alias("rows"))
    return rows.join(first, "bucket", "left").select("bucket", r6(F.coalesce("new", F.lit(0)) / F.col("rows")).alias("learning"))


def _cp_curve(s, sf, order):
    bk = v.cp_bk(s, sf)
    parts = [F.col("nation"), F.col("segment")] if isinstance(order[0], str) else [F.floor(order[0] / 100)]
    d = v.with_places(v.cp(s, sf), order, parts)
    return T.leaf_curve(T.candidates(T.cook(d.select("pos", *bk), bk), bk), bk, "pos", 500)


def _cp_curve_sql(order):
    return f"WITH {CP_SQL}, o AS (SELECT c_custkey, row_number() OVER (ORDER BY {order}) - 1 AS pos FROM profile), f AS (SELECT min(pos) AS p FROM cp JOIN o USING (c_custkey) GROUP BY region, segment, balance, orders, spend, mean_order), b AS (SELECT CAST(p // 500 AS BIGINT) AS bucket, count(*) AS new_cells FROM f GROUP BY 1) SELECT bucket, new_cells, CAST(sum(new_cells) OVER (ORDER BY bucket) AS BIGINT) AS total_cells FROM b"


query("win_leaf_curve_sorted", _cp_curve_sql("nation, segment, c_custkey"))(lambda s, sf: _cp_curve(s, sf, ["nation", "segment", "c_custkey"]))
query("win_leaf_curve_shuffled", _cp_curve_sql("(c_custkey * 7919) % 10007, c_custkey"))(lambda s, sf: _cp_curve(s, sf, [(F.col("c_custkey") * 7919) % 10007, "c_custkey"]))


@query("m_domain_product", f"WITH {STAR_SQL}, c AS (SELECT count(*) AS cells FROM (SELECT DISTINCT p_type, segment, priority, region, disc, line FROM w1)), n AS (SELECT count(*) AS rows FROM w1) SELECT CAST(57750 AS BIGINT) AS product, cells, rows, round(cells / 57750.0, 6) AS occupancy, round(cells / CAST(rows AS DOUBLE), 6) AS novelty FROM c, n")
def m_domain_product(s, sf):
    from lingsum.operators.reduce import vocabulary_size

    product = vocabulary_size(v.w1_bk(s, sf))
    d = v.w1(s, sf).groupBy(*v.W1).count().agg(F.count("*").alias("cells"), F.sum("count").alias("rows"))
    return d.select(F.lit(product).cast("long").alias("product"), "cells", "rows", r6(F.col("cells") / product).alias("occupancy"), r6(F.col("cells") / F.col("rows")).alias("novelty"))


@query("m_expansion", f"WITH {CP_SQL} SELECT round(count(*) / CAST((SELECT count(*) FROM profile) AS DOUBLE), 6) AS fuzzy, 1.0 AS crisp FROM cp")
def m_expansion(s, sf):
    bk = v.cp_bk(s, sf)
    d = v.cp(s, sf)
    sharp = {a: x.crisp() if isinstance(x, V.Variable) else x for a, x in bk.items()}
    count = lambda b, n: T.candidates(T.cook(d, b), b).agg(F.count("*").alias(n))
    return count(bk, "f").crossJoin(count(sharp, "c")).crossJoin(d.agg(F.count("*").alias("n"))).select(r6(F.col("f") / F.col("n")).alias("fuzzy"), (F.col("c") / F.col("n")).alias("crisp"))


@query("m_embedding_cells", "SELECT CASE WHEN embedding[1] <= -0.05 THEN 'low' WHEN embedding[1] <= 0.05 THEN 'mid' ELSE 'high' END AS d0, CASE WHEN embedding[2] <= -0.05 THEN 'low' WHEN embedding[2] <= 0.05 THEN 'mid' ELSE 'high' END AS d1, CASE WHEN embedding[3] <= -0.05 THEN 'low' WHEN embedding[3] <= 0.05 THEN 'mid' ELSE 'high' END AS d2, CAST(label AS VARCHAR) AS label, count(*) AS n FROM embeddings GROUP BY ALL")
def m_embedding_cells(s, sf):
    d, bk = v.em(s, sf)
    return T.labels(T.cells_of(d, bk), bk).select(*bk, F.col("n_cand").alias("n"))


@query("m_text_cells", f"WITH {v.DL_SQL} SELECT lang, quality, toxic, label, count(*) AS n_cand, round(sum(degree), 6) AS weight FROM dl GROUP BY ALL")
def m_text_cells(s, sf):
    return T.labels(T.cells_of(v.dl(s, sf), v.DL), v.DL).select("lang", "quality", "toxic", F.col("n_chars").alias("label"), "n_cand", r6("weight").alias("weight"))


@query("m_pages_cells", "SELECT regexp_extract(html, 'lang=\"?([a-z]+)', 1) AS lang, CASE WHEN n <= 2 THEN 'few' WHEN n <= 10 THEN 'some' ELSE 'many' END AS links, CASE WHEN length(html) <= 2000 THEN 'short' ELSE 'long' END AS size, count(*) AS n FROM (SELECT html, len(regexp_extract_all(html, '<a ')) AS n FROM pages) GROUP BY ALL")
def m_pages_cells(s, sf):
    links = F.regexp_count("html", F.lit("<a "))
    d = t(s, sf, "pages").select(F.regexp_extract("html", 'lang="?([a-z]+)', 1).alias("lang"), F.when(links <= 2, "few").when(links <= 10, "some").otherwise("many").alias("links"), F.when(F.length("html") <= 2000, "short").otherwise("long").alias("size"))
    return d.groupBy("lang", "links", "size").agg(F.count("*").alias("n"))


@query("m_conversation_cells", "SELECT role, CASE WHEN turn <= 1 THEN 'opening' WHEN turn <= 4 THEN 'middle' ELSE 'late' END AS stage, CASE WHEN length(text) <= 100 THEN 'short' WHEN length(text) <= 400 THEN 'medium' ELSE 'long' END AS size, count(*) AS n FROM conversations GROUP BY ALL")
def m_conversation_cells(s, sf):
    d = t(s, sf, "conversations").select("role", F.when(F.col("turn") <= 1, "opening").when(F.col("turn") <= 4, "middle").otherwise("late").alias("stage"), F.when(F.length("text") <= 100, "short").when(F.length("text") <= 400, "medium").otherwise("long").alias("size"))
    return d.groupBy("role", "stage", "size").agg(F.count("*").alias("n"))


@query("m_extension", f"WITH {CB_SQL} SELECT c_custkey, round(degree, 6) AS degree FROM cb WHERE segment = 'BUILDING' AND label = 'wealthy'")
def m_extension(s, sf):
    """The rows below the leaf of wealthy builders: node, its cells, their candidates."""
    from lingsum.operators.applications import query_masks
    from lingsum.queries.methods import customer_tree

    h, _ = customer_tree(s, sf)
    want = query_masks(CB, {"segment": ["BUILDING"], "balance": ["wealthy"]})
    leaf = h.leaves().where(F.col("intent") == F.array(*[F.lit(m).cast("long") for m in want])).select("node_id").first()["node_id"]
    # the label is a value range, so it reaches the scan
    low, _ = BALANCE.label_range("wealthy")
    cand = T.candidates(T.cook(v.cb(s, sf).where(F.col("balance") > low), CB), CB).withColumn("cell_id", T.cell_id(CB))
    return cand.join(h.extension_of(leaf), "cell_id", "left_semi").select("c_custkey", r6("d_balance").alias("degree"))


@query("m_boundary_flips", f"WITH {bk_sql(BALANCE, 'bk')}, f AS (SELECT c_custkey, max(CASE WHEN {degree_sql('c_acctbal')} > 0 AND {degree_sql('c_acctbal + 100')} > 0 THEN 1 ELSE 0 END) AS shared FROM customer, bk k GROUP BY 1), c AS (SELECT CASE WHEN c_acctbal <= 0 THEN 0 WHEN c_acctbal <= 2000 THEN 1 WHEN c_acctbal <= 5000 THEN 2 WHEN c_acctbal <= 8000 THEN 3 ELSE 4 END AS a, CASE WHEN c_acctbal + 100 <= 0 THEN 0 WHEN c_acctbal + 100 <= 2000 THEN 1 WHEN c_acctbal + 100 <= 5000 THEN 2 WHEN c_acctbal + 100 <= 8000 THEN 3 ELSE 4 END AS b FROM customer) SELECT (SELECT count(*) FROM f WHERE shared = 0) AS fuzzy, (SELECT count(*) FROM c WHERE a <> b) AS crisp")
def m_boundary_flips(s, sf):
    def flips(var):
        sets = lambda x: F.transform(T.cook_value(x, var), lambda p: p["pos"])
        return F.count_if(~F.arrays_overlap(sets(F.col("balance")), sets(F.col("balance") + 100)))

    return v.cb(s, sf).agg(flips(BALANCE).alias("fuzzy"), flips(BALANCE.crisp()).alias("crisp"))


@query("m_raw_cells", "SELECT p_brand, p_type, CAST(p_size AS VARCHAR) AS p_size, count(*) AS n FROM part GROUP BY ALL")
def m_raw_cells(s, sf):
    """No translation: values through a dictionary, cells by numbers, and the values back."""
    d = t(s, sf, "part").select("p_brand", "p_type", F.col("p_size").cast("string").alias("p_size"))
    words = T.dictionary(d, ["p_brand", "p_type", "p_size"])
    return T.undictionary(T.raw_cells(d, words), words).select("p_brand", "p_type", "p_size", "n")


@query("m_nominal_join", "WITH w AS (SELECT p_brand AS label, row_number() OVER (ORDER BY p_brand) - 1 AS pos FROM (SELECT DISTINCT p_brand FROM part)) SELECT pos, count(*) AS n FROM part JOIN w ON p_brand = label GROUP BY 1")
def m_nominal_join(s, sf):
    """A nominal vocabulary as a table: joined, and broadcast only while counted to be small."""
    d = t(s, sf, "part").select("p_brand")
    words = d.select(F.col("p_brand").alias("label")).distinct()
    table = v.with_places(words, ["label"], [F.substring("label", 1, 7)])
    return T.nominal_join(d, "p_brand", table).groupBy("pos").agg(F.count("*").alias("n"))
