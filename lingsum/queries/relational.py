"""Queries of the surrounding relational operators on the workload views."""

from __future__ import annotations

import uuid

import pandas as pd
from pyspark.sql import Window
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import membership
from lingsum.operators import cost as C
from lingsum.operators import translate as T
from lingsum.queries import views as v
from lingsum.queries.registry import query
from lingsum.queries.translation import cb_candidates
from lingsum.queries.views import BALANCE, CB_SQL, EV_SQL, STAR_SQL, bk_sql, degree_sql, t
from lingsum.sources.records import guess_row_tag_of, parse_number, read_xml_records, to_messages

r6 = lambda c: F.round(c, 6)


def scratch(s) -> str:
    """A folder that all executors share; the warehouse only if the session runs on one machine."""
    base = s.conf.get("spark.checkpoint.dir", None)
    if base is None and not s.sparkContext.master.startswith("local"):
        raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
    base = base or s.conf.get("spark.sql.warehouse.dir")
    return f"{base}/scratch-{uuid.uuid4().hex}"


def q(name, sql, f):
    query(name, sql)(f)


# scans and sinks
CUST = "SELECT c_custkey, c_mktsegment, c_acctbal FROM customer"
q("scan_parquet", "SELECT * FROM nation", lambda s, sf: t(s, sf, "nation"))
q("scan_pruned", "SELECT c_custkey, c_acctbal FROM customer WHERE c_acctbal > 7500 AND c_mktsegment = 'BUILDING'", lambda s, sf: t(s, sf, "customer").where("c_acctbal > 7500 and c_mktsegment = 'BUILDING'").select("c_custkey", "c_acctbal"))


def roundtrip(fmt, **options):
    def run(s, sf):
        d = t(s, sf, "customer").select("c_custkey", "c_mktsegment", "c_acctbal")
        path = scratch(s)
        d.write.format(fmt).options(**options).save(path)
        return s.read.format(fmt).options(**options).schema(d.schema).load(path)

    return run


for fmt, options in (("csv", {"header": "true"}), ("json", {}), ("orc", {})):
    q(f"scan_{fmt}_roundtrip", CUST, roundtrip(fmt, **options))

XML_SQL = "SELECT CAST(c_custkey AS VARCHAR) AS custkey, c_mktsegment AS segment, c_acctbal AS balance FROM customer"


def xml_document(s, sf, form):
    """All customers as documents, one per partition; balances written with thousands marks."""
    d = t(s, sf, "customer").select(F.col("c_custkey").cast("string").alias("custkey"), F.col("c_mktsegment").alias("segment"), F.format_number("c_acctbal", 2).alias("balance"))
    if form == "elements":
        body = F.concat(*[x for c in d.columns for x in (F.lit(f"<{c}>"), F.col(c), F.lit(f"</{c}>"))])
        row = F.concat(F.lit("<client>"), body, F.lit("</client>"))
    else:
        row = F.concat(F.lit("<client "), *[x for c in d.columns for x in (F.lit(f'{c}="'), F.col(c), F.lit('" '))], F.lit("></client>"))
    path = scratch(s)
    d.select(row.alias("value")).write.option("lineSep", "\n").text(f"{path}/rows")
    s.read.text(f"{path}/rows").mapInPandas(as_document, "value string").write.text(f"{path}/documents")
    return f"{path}/documents"


def as_document(frames):
    """The rows of a partition within one root."""
    yield pd.DataFrame({"value": ["<clients>"]})
    yield from frames
    yield pd.DataFrame({"value": ["</clients>"]})


def xml_form(form):
    def run(s, sf):
        d = read_xml_records(s, xml_document(s, sf, form))
        return d.select("custkey", "segment", parse_number(F.col("balance")).alias("balance"))

    return run


q("scan_xml_elements", XML_SQL, xml_form("elements"))
q("scan_xml_attributes", XML_SQL, xml_form("attributes"))
q("xml_guess_root", "SELECT 'elements' AS form, 'client' AS tag UNION ALL SELECT 'attributes', 'client'", lambda s, sf: s.createDataFrame([(f, guess_row_tag_of(s, xml_document(s, sf, f))) for f in ("elements", "attributes")], "form string, tag string"))
q("fn_parse_number", "SELECT c_custkey, c_acctbal AS x FROM customer", lambda s, sf: t(s, sf, "customer").select("c_custkey", parse_number(F.format_number("c_acctbal", 2)).alias("x")))
q("sink_messages_json", None, lambda s, sf: to_messages(cb_candidates(s, sf), ["c_custkey", "segment", "balance", "share"]))
q("sink_messages_xml", None, lambda s, sf: to_messages(cb_candidates(s, sf), ["c_custkey", "segment", "balance", "share"], "xml"))

# projections and filters on labels
q("project_labels", f"WITH {CB_SQL} SELECT DISTINCT segment, label FROM cb", lambda s, sf: cb_candidates(s, sf).select("segment", F.col("balance").alias("label")).distinct())
q("filter_alpha", f"WITH {CB_SQL} SELECT c_custkey, label FROM cb WHERE degree >= 0.8", lambda s, sf: cb_candidates(s, sf).where("d_balance >= 0.8").select("c_custkey", F.col("balance").alias("label")))
q("filter_label_in", f"WITH {CB_SQL} SELECT DISTINCT c_custkey FROM cb WHERE label IN ('low', 'moderate')", lambda s, sf: v.cb(s, sf).where(F.exists(T.cook_value(F.col("balance"), BALANCE), lambda p: p["pos"].isin(1, 2))).select("c_custkey"))

# joins
q("join_star_broadcast", f"WITH {STAR_SQL} SELECT p_type, r_name AS region, count(*) AS n FROM star GROUP BY 1, 2", lambda s, sf: v.star(s, sf).groupBy("p_type", "region").agg(F.count("*").alias("n")))
OL_SQL = "SELECT o_orderpriority AS priority, count(*) AS n, round(sum(l_quantity), 6) AS quantity FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"


def order_lines(hint):
    return lambda s, sf: t(s, sf, "orders").hint(hint).join(t(s, sf, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy(F.col("o_orderpriority").alias("priority")).agg(F.count("*").alias("n"), r6(F.sum("l_quantity")).alias("quantity"))


q("join_sortmerge_orders_lineitem", OL_SQL, order_lines("merge"))
q("join_shuffle_hash", OL_SQL, order_lines("shuffle_hash"))


def join_range_bk(s, sf):
    """The vocabulary as a table joined by range: right, but the expression form is what scales."""
    bk = s.createDataFrame([(x.label, x.a, x.d) for x in BALANCE.terms], "label string, a double, d double")
    return t(s, sf, "customer").join(F.broadcast(bk), (F.col("c_acctbal") > F.col("a")) & (F.col("c_acctbal") < F.col("d"))).select("c_custkey", "label")


q("join_range_bk", f"WITH {bk_sql(BALANCE, 'bk')} SELECT c_custkey, label FROM customer JOIN bk ON c_acctbal > a AND c_acctbal < d", join_range_bk)
HALF = "WITH h AS (SELECT c_custkey % 2 AS half, n_name || '/' || CAST(CAST(floor(c_acctbal / 100) AS INTEGER) AS VARCHAR) AS nation, c_mktsegment AS segment FROM customer JOIN nation ON c_nationkey = n_nationkey), k AS (SELECT DISTINCT nation, segment FROM h WHERE half = 0), d AS (SELECT DISTINCT nation, segment FROM h WHERE half = 1)"


def halves(s, sf):
    """Cells of even and of odd customers, with a balance band so that some cells are new at every scale."""
    band = F.concat_ws("/", "nation", F.floor(F.col("balance") / 100).cast("int").cast("string"))
    h = v.cbr(s, sf).select((F.col("c_custkey") % 2).alias("half"), band.alias("nation"), "segment")
    return h.where("half = 0").select("nation", "segment").distinct(), h.where("half = 1").select("nation", "segment").distinct(), h


q("join_semi_known_cells", f"{HALF} SELECT * FROM d WHERE EXISTS (SELECT 1 FROM k WHERE k.nation = d.nation AND k.segment = d.segment)", lambda s, sf: (lambda k, d, _: d.join(k, ["nation", "segment"], "left_semi"))(*halves(s, sf)))
q("join_anti_new_cells", f"{HALF} SELECT * FROM d WHERE NOT EXISTS (SELECT 1 FROM k WHERE k.nation = d.nation AND k.segment = d.segment)", lambda s, sf: (lambda k, d, _: d.join(k, ["nation", "segment"], "left_anti"))(*halves(s, sf)))
q("set_union_cells", f"{HALF} SELECT * FROM k UNION SELECT * FROM d", lambda s, sf: (lambda k, d, _: k.unionByName(d).distinct())(*halves(s, sf)))
q("set_intersect_cells", f"{HALF} SELECT * FROM k INTERSECT SELECT * FROM d", lambda s, sf: (lambda k, d, _: k.intersect(d))(*halves(s, sf)))
q("set_except_cells", f"{HALF} SELECT * FROM k EXCEPT SELECT * FROM d", lambda s, sf: (lambda k, d, _: k.subtract(d))(*halves(s, sf)))
q("set_except_all", f"{HALF} SELECT segment FROM h WHERE half = 0 EXCEPT ALL SELECT segment FROM h WHERE half = 1", lambda s, sf: (lambda k, d, h: h.where("half = 0").select("segment").exceptAll(h.where("half = 1").select("segment")))(*halves(s, sf)))
q("join_left_profile", "SELECT c_custkey, count(o_orderkey) AS orders FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY 1", lambda s, sf: t(s, sf, "customer").join(t(s, sf, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").alias("n")), "c_custkey", "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("orders")))
q("join_full_drift", f"WITH {EV_SQL}, a AS (SELECT label, sum(degree) AS x FROM ev WHERE ts < TIMESTAMP '2024-01-16' GROUP BY 1), b AS (SELECT label, sum(degree) AS x FROM ev WHERE ts >= TIMESTAMP '2024-01-16' GROUP BY 1) SELECT coalesce(a.label, b.label) AS label, round(coalesce(a.x, 0), 6) AS before, round(coalesce(b.x, 0), 6) AS after FROM a FULL JOIN b ON a.label = b.label", lambda s, sf: drifted(s, sf))


def drifted(s, sf):
    from lingsum.operators.applications import drift

    bk = {"value": v.VALUE}
    part = lambda d: T.label_measures(T.cells_of(d, bk), bk)
    e = v.ev(s, sf)
    d = drift(part(e.where("ts < timestamp'2024-01-16'")), part(e.where("ts >= timestamp'2024-01-16'")))
    return d.select("label", r6("before").alias("before"), r6("after").alias("after"))


q("join_asof_event_price", "SELECT e.event_id, p.event_id AS purchase_id FROM events e ASOF JOIN (SELECT * FROM events WHERE event_type = 'purchase') p ON e.user_id = p.user_id AND e.event_id > p.event_id WHERE e.event_type = 'click'", lambda s, sf: asof(s, sf))


def asof(s, sf):
    """The last purchase of the same user before each click: one window over the user's events."""
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, -1)
    last = F.last(F.when(F.col("event_type") == "purchase", F.col("event_id")), ignorenulls=True).over(w)
    return t(s, sf, "events").select("event_id", "event_type", last.alias("purchase_id")).where("event_type = 'click' and purchase_id is not null").select("event_id", "purchase_id")


q("join_interval_ship", "SELECT o_orderkey, l_linenumber, l_partkey, l_suppkey FROM orders JOIN lineitem ON l_orderkey = o_orderkey AND l_shipdate BETWEEN o_orderdate AND o_orderdate + INTERVAL 30 DAY", lambda s, sf: t(s, sf, "orders").join(t(s, sf, "lineitem"), (F.col("l_orderkey") == F.col("o_orderkey")) & F.col("l_shipdate").between(F.col("o_orderdate"), F.col("o_orderdate") + F.expr("interval 30 days"))).select("o_orderkey", "l_linenumber", "l_partkey", "l_suppkey"))
NS = "WITH x AS (SELECT CASE WHEN c_custkey % 5 = 0 THEN NULL ELSE c_mktsegment END AS g, count(*) AS n FROM customer GROUP BY 1)"
q("join_null_safe", f"{NS} SELECT a.g AS label, a.n + b.n AS n FROM x a JOIN x b ON a.g IS NOT DISTINCT FROM b.g", lambda s, sf: null_safe(s, sf))


def null_safe(s, sf):
    x = t(s, sf, "customer").groupBy(F.when(F.col("c_custkey") % 5 == 0, None).otherwise(F.col("c_mktsegment")).alias("g")).agg(F.count("*").alias("n"))
    y = x.select(F.col("g").alias("h"), F.col("n").alias("m"))
    return x.join(y, F.col("g").eqNullSafe(F.col("h"))).select(F.col("g").alias("label"), (F.col("n") + F.col("m")).alias("n"))


# aggregates
W1D = f"WITH {STAR_SQL}"
q("agg_distinct_cells", f"{W1D} SELECT count(*) AS cells FROM (SELECT DISTINCT p_type, segment, priority, region, disc, line FROM w1)", lambda s, sf: v.w1(s, sf).agg(F.countDistinct(*v.W1).alias("cells")))
q("agg_approx_cells", None, lambda s, sf: v.w1(s, sf).agg(F.hll_sketch_estimate(F.hll_sketch_agg(F.concat_ws("|", *v.W1))).alias("sketch"), F.approx_count_distinct(F.concat_ws("|", *v.W1)).alias("approx")))
CUBE_SQL = f"WITH {CB_SQL} SELECT coalesce(segment, 'all') AS segment, coalesce(label, 'all') AS label, count(*) AS n, round(sum(degree), 6) AS weight FROM cb GROUP BY "


def cubed(how):
    def run(s, sf):
        d = cb_candidates(s, sf).withColumn("label", F.col("balance"))
        g = {"rollup": d.rollup("segment", "label"), "cube": d.cube("segment", "label"), "sets": d.groupingSets([["segment"], ["label"]], "segment", "label")}[how]
        return g.agg(F.count("*").alias("n"), r6(F.sum("share")).alias("weight")).select(F.coalesce("segment", F.lit("all")).alias("segment"), F.coalesce("label", F.lit("all")).alias("label"), "n", "weight")

    return run


q("agg_rollup_labels", CUBE_SQL + "ROLLUP(segment, label)", cubed("rollup"))
q("agg_cube_labels", CUBE_SQL + "CUBE(segment, label)", cubed("cube"))
q("agg_grouping_sets", CUBE_SQL + "GROUPING SETS((segment), (label))", cubed("sets"))
q("agg_filter_clause", f"WITH {CB_SQL} SELECT segment, count(*) FILTER (WHERE label = 'low') AS low, count(*) FILTER (WHERE label = 'wealthy') AS wealthy FROM cb GROUP BY 1", lambda s, sf: cb_candidates(s, sf).groupBy("segment").agg(F.count_if(F.col("balance") == "low").alias("low"), F.count_if(F.col("balance") == "wealthy").alias("wealthy")))
q("agg_pivot_labels", f"WITH {CB_SQL} SELECT segment, count(*) FILTER (WHERE label = 'low') AS low, count(*) FILTER (WHERE label = 'moderate') AS moderate FROM cb GROUP BY 1", lambda s, sf: cb_candidates(s, sf).groupBy("segment").pivot("balance", ["low", "moderate"]).count())
q("agg_collect_labels", f"WITH {CB_SQL} SELECT segment, string_agg(DISTINCT label, ',' ORDER BY label) AS labels FROM cb GROUP BY 1", lambda s, sf: cb_candidates(s, sf).groupBy("segment").agg(F.array_join(F.array_sort(F.collect_set("balance")), ",").alias("labels")))
q("agg_max_by", "SELECT c_mktsegment AS segment, arg_max(c_custkey, c_acctbal) AS best FROM customer GROUP BY 1", lambda s, sf: t(s, sf, "customer").groupBy(F.col("c_mktsegment").alias("segment")).agg(F.max_by("c_custkey", "c_acctbal").alias("best")))

# windows
first_w = lambda: Window.partitionBy(*v.W1).orderBy("pos")
q("win_first_occurrence", f"{W1D} SELECT count(*) FILTER (WHERE rn = 1) AS firsts, count(*) AS rows FROM (SELECT row_number() OVER (PARTITION BY p_type, segment, priority, region, disc, line ORDER BY pos) AS rn FROM w1)", lambda s, sf: v.w1(s, sf, True).withColumn("rn", F.row_number().over(first_w())).agg(F.count_if(F.col("rn") == 1).alias("firsts"), F.count("*").alias("rows")))
q("win_novelty_rate", f"{W1D}, f AS (SELECT CAST(pos // 10000 AS BIGINT) AS bucket, CASE WHEN row_number() OVER (PARTITION BY p_type, segment, priority, region, disc, line ORDER BY pos) = 1 THEN 1 ELSE 0 END AS isnew FROM w1) SELECT bucket, round(avg(isnew), 6) AS rate FROM f GROUP BY 1", lambda s, sf: v.w1(s, sf, True).withColumn("isnew", (F.row_number().over(first_w()) == 1).cast("double")).groupBy(F.floor(F.col("pos") / 10_000).alias("bucket")).agg(r6(F.avg("isnew")).alias("rate")))
SUP = f"WITH {CB_SQL}, z AS (SELECT segment, label, count(*) AS n FROM cb GROUP BY 1, 2)"
zed = lambda s, sf: cb_candidates(s, sf).groupBy("segment", F.col("balance").alias("label")).agg(F.count("*").alias("n"))
by_n = lambda: Window.partitionBy("segment").orderBy(F.desc("n"), "label")
q("win_rank_summaries", f"{SUP} SELECT segment, label, CAST(rank() OVER (PARTITION BY segment ORDER BY n DESC) AS INTEGER) AS r FROM z", lambda s, sf: zed(s, sf).select("segment", "label", F.rank().over(Window.partitionBy("segment").orderBy(F.desc("n"))).alias("r")))
q("win_dense_rank_dict", "SELECT p_brand, CAST(dense_rank() OVER (ORDER BY p_brand) AS INTEGER) AS code FROM (SELECT DISTINCT p_brand FROM part)", lambda s, sf: t(s, sf, "part").select("p_brand").distinct().select("p_brand", F.dense_rank().over(Window.orderBy("p_brand")).alias("code")))
q("win_ntile_bk", "SELECT n_name, CAST(ntile(5) OVER (ORDER BY n_nationkey) AS INTEGER) AS band FROM nation", lambda s, sf: t(s, sf, "nation").select("n_name", F.ntile(5).over(Window.orderBy("n_nationkey")).alias("band")))
q("win_percent_rank", f"{SUP} SELECT segment, label, round(percent_rank() OVER (PARTITION BY segment ORDER BY n), 6) AS p FROM z", lambda s, sf: zed(s, sf).select("segment", "label", r6(F.percent_rank().over(Window.partitionBy("segment").orderBy("n"))).alias("p")))
DAY = f"WITH {EV_SQL}, z AS (SELECT label, CAST(day(ts) AS INTEGER) AS day, count(*) AS n FROM ev GROUP BY 1, 2)"


def days(s, sf):
    bk = {"value": v.VALUE}
    return T.labels(T.candidates(T.cook(v.ev(s, sf), bk), bk), bk).groupBy(F.col("value").alias("label"), F.dayofmonth("ts").alias("day")).agg(F.count("*").alias("n"))


q("win_lag_drift", f"{DAY} SELECT label, day, n - lag(n) OVER (PARTITION BY label ORDER BY day) AS change FROM z", lambda s, sf: days(s, sf).select("label", "day", (F.col("n") - F.lag("n").over(Window.partitionBy("label").orderBy("day"))).alias("change")))
q("win_running_share", f"{DAY} SELECT label, day, round(sum(n) OVER (PARTITION BY label ORDER BY day) / CAST(sum(n) OVER (PARTITION BY label) AS DOUBLE), 6) AS share FROM z", lambda s, sf: days(s, sf).select("label", "day", r6(F.sum("n").over(Window.partitionBy("label").orderBy("day")) / F.sum("n").over(Window.partitionBy("label"))).alias("share")))
q("win_range_frame", f"{DAY} SELECT label, day, CAST(sum(n) OVER (PARTITION BY label ORDER BY day RANGE BETWEEN 2 PRECEDING AND CURRENT ROW) AS BIGINT) AS n3 FROM z", lambda s, sf: days(s, sf).select("label", "day", F.sum("n").over(Window.partitionBy("label").orderBy("day").rangeBetween(-2, 0)).alias("n3")))

# sort and top-k
TOP = f"{SUP} SELECT segment, label, n FROM z ORDER BY n DESC, segment, label"
q("topk_cells", f"{TOP} LIMIT 7", lambda s, sf: zed(s, sf).orderBy(F.desc("n"), "segment", "label").limit(7))
q("limit_offset", f"{TOP} LIMIT 5 OFFSET 5", lambda s, sf: zed(s, sf).orderBy(F.desc("n"), "segment", "label").offset(5).limit(5))
q("sort_cells", TOP, lambda s, sf: zed(s, sf).orderBy(F.desc("n"), "segment", "label"))
q("topk_per_group", f"{SUP} SELECT segment, label, n FROM z QUALIFY row_number() OVER (PARTITION BY segment ORDER BY n DESC, label) <= 2", lambda s, sf: zed(s, sf).withColumn("r", F.row_number().over(by_n())).where("r <= 2").drop("r"))

# functions
q("fn_regexp_tags", "SELECT page_id, CAST(len(regexp_extract_all(html, '<p')) AS INTEGER) AS paragraphs FROM pages", lambda s, sf: t(s, sf, "pages").select("page_id", F.size(F.regexp_extract_all("html", F.lit("(<p)"), 1)).alias("paragraphs")))
q("fn_split_words", "SELECT split_part(p_name, ' ', 1) AS adjective, count(*) AS n FROM part GROUP BY 1", lambda s, sf: t(s, sf, "part").groupBy(F.split("p_name", " ")[0].alias("adjective")).agg(F.count("*").alias("n")))
q("fn_hour_band", "SELECT CAST(hour(ts) // 6 AS VARCHAR) AS band, count(*) AS n FROM events GROUP BY 1", lambda s, sf: v.ev(s, sf).groupBy("band").agg(F.count("*").alias("n")))
q("fn_season", "SELECT CAST(quarter(o_orderdate) AS INTEGER) AS season, count(*) AS n FROM orders GROUP BY 1", lambda s, sf: t(s, sf, "orders").groupBy(F.quarter("o_orderdate").alias("season")).agg(F.count("*").alias("n")))
q("fn_recency", "SELECT o_custkey, CAST(date_diff('day', CAST(max(o_orderdate) AS DATE), DATE '2002-01-01') AS INTEGER) AS days FROM orders GROUP BY 1", lambda s, sf: t(s, sf, "orders").groupBy("o_custkey").agg(F.datediff(F.lit("2002-01-01").cast("date"), F.max("o_orderdate").cast("date")).alias("days")))
q("fn_epoch_days", "SELECT o_orderkey, CAST(date_diff('day', DATE '1970-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS d FROM orders", lambda s, sf: t(s, sf, "orders").select("o_orderkey", F.unix_date(F.col("o_orderdate").cast("date")).alias("d")))
LINE_CELL = ("l_linenumber", "l_discount", "l_tax", "l_returnflag", "l_linestatus")
SUPPLIED = f"WITH g AS (SELECT l_suppkey, CAST(count(*) AS DOUBLE) AS l FROM (SELECT DISTINCT l_suppkey, {', '.join(LINE_CELL)} FROM lineitem) GROUP BY 1)"
FANS = (2.0, 6.0, 10.0)
FANS_SQL = f"(VALUES {', '.join(f'({b})' for b in FANS)}) t(b)"


def by_fan(d):
    """Rows once per fan-out of a tree: the column ``b``."""
    return d.withColumn("b", F.explode(F.array(*[F.lit(b) for b in FANS])))


def supplied(s, sf):
    """The leaves of a tree over each supplier's items: their distinct cells, as ``l``."""
    return t(s, sf, "lineitem").select("l_suppkey", *LINE_CELL).distinct().groupBy("l_suppkey").agg(F.count("*").cast("double").alias("l"))


def costed(d):
    """Cost and depth of taking one candidate in, by fan-out, leaves and attributes."""
    return d.withColumns({"cost": F.round(C.incorporation(F.col("b"), F.col("l"), F.col("n")), 3), "depth": r6(C.depth(F.col("b"), F.col("l")))})


COST_OF = "round(ln(l) / ln(b) * (b + 3) * b * n, 3) AS cost, round(ln(l) / ln(b), 6) AS depth"
q("fn_cost_model", f"{SUPPLIED} SELECT l_suppkey, CAST(b AS DOUBLE) AS b, l, n, {COST_OF} FROM (SELECT l_suppkey, l, CAST({len(LINE_CELL)} AS DOUBLE) AS n FROM g), {FANS_SQL}", lambda s, sf: costed(by_fan(supplied(s, sf)).select("l_suppkey", "b", "l", F.lit(float(len(LINE_CELL))).alias("n"))))


def leaves_by_attributes(s, sf):
    """The leaves of trees over the items by their first 1, 2, ... attributes: the distinct cells, as ``l``, of ``n`` attributes."""
    cells = t(s, sf, "lineitem").select(*LINE_CELL).distinct()
    firsts = F.array(*[F.struct(F.lit(float(n)).alias("n"), F.to_json(F.array(*[F.col(c).cast("string") for c in LINE_CELL[:n]])).alias("cell")) for n in range(1, len(LINE_CELL) + 1)])
    return cells.select(F.explode(firsts).alias("x")).select("x.*").distinct().groupBy("n").agg(F.count("*").cast("double").alias("l"))


LEAVES_SQL = "WITH g AS (" + " UNION ALL ".join(f"SELECT CAST({n} AS DOUBLE) AS n, CAST(count(*) AS DOUBLE) AS l FROM (SELECT DISTINCT {', '.join(LINE_CELL[:n])} FROM lineitem)" for n in range(1, len(LINE_CELL) + 1)) + ")"
q("m_cost_model", f"{LEAVES_SQL} SELECT CAST(b AS DOUBLE) AS b, l, n, {COST_OF} FROM g, {FANS_SQL}", lambda s, sf: costed(by_fan(leaves_by_attributes(s, sf)).select("b", "l", "n")))
SPACE_SQL = "SELECT CAST(b AS DOUBLE) AS b, CAST(d AS DOUBLE) AS d, round((pow(b, d + 1) - 1) / (b - 1), 3) AS nodes, round((pow(b, d + 1) - 1) / (b - 1) * 3, 3) AS kb FROM (VALUES (2.0),(6.0),(10.0)) t(b), (VALUES (3.0),(7.0)) u(d)"


def space_grid(s, sf):
    g = s.createDataFrame([(b, d) for b in (2.0, 6.0, 10.0) for d in (3.0, 7.0)], "b double, d double")
    return g.select("b", "d", F.round(C.tree_nodes(F.col("b"), F.col("d")), 3).alias("nodes"), F.round(C.space_kb(F.col("b"), F.col("d")), 3).alias("kb"))




def supplied_space(s, sf):
    """Nodes and kilobytes of the full tree that holds each supplier's leaves: as many levels as they need."""
    d = by_fan(supplied(s, sf)).withColumn("d", F.ceil(r6(C.depth(F.col("b"), F.col("l")))).cast("double"))
    return d.select("l_suppkey", "b", "d", F.round(C.tree_nodes(F.col("b"), F.col("d")), 3).alias("nodes"), F.round(C.space_kb(F.col("b"), F.col("d")), 3).alias("kb"))


q("fn_space_model", f"{SUPPLIED}, x AS (SELECT l_suppkey, CAST(b AS DOUBLE) AS b, CAST(ceil(round(ln(l) / ln(b), 6)) AS DOUBLE) AS d FROM g, {FANS_SQL}) SELECT l_suppkey, b, d, round((pow(b, d + 1) - 1) / (b - 1), 3) AS nodes, round((pow(b, d + 1) - 1) / (b - 1) * 3, 3) AS kb FROM x", supplied_space)
q("m_space_model", SPACE_SQL, space_grid)
LINE_ATTRS = ("l_orderkey", "l_partkey", "l_suppkey", "l_linenumber", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate")


def messages(s, sf):
    """The messages by which each supplier's items are sent, by the number of attributes that an item holds."""
    held = sum((F.col(c).isNotNull().cast("int") for c in LINE_ATTRS[1:]), F.col(LINE_ATTRS[0]).isNotNull().cast("int"))
    return t(s, sf, "lineitem").select("l_suppkey", held.alias("n")).groupBy("l_suppkey", "n").agg(F.count("*").alias("messages"), F.sum(C.message_bytes(F.col("n"))).alias("bytes"))


q("m_message_size", f"SELECT l_suppkey, n, count(*) AS messages, CAST(sum(1000 + 20 * n) AS BIGINT) AS bytes FROM (SELECT l_suppkey, CAST({' + '.join(f'({c} IS NOT NULL)::INTEGER' for c in LINE_ATTRS)} AS INTEGER) AS n FROM lineitem) GROUP BY 1, 2", messages)
q("fn_bits", f"WITH {CB_SQL} SELECT c_custkey, CAST(bit_or(1 << pos) AS BIGINT) AS mask, CAST(bit_count(bit_or(1 << pos)) AS INTEGER) AS n FROM cb GROUP BY 1", lambda s, sf: v.cb(s, sf).select("c_custkey", F.aggregate(T.cook_value(F.col("balance"), BALANCE), F.lit(0).cast("long"), lambda a, p: a.bitwiseOR(F.call_function("shiftleft", F.lit(1).cast("long"), p["pos"]))).alias("mask")).select("c_custkey", "mask", F.bit_count("mask").alias("n")))
PP = "WITH " + ", ".join([v.grade_sql("part", "p_partkey", "CAST(p_size AS DOUBLE)", v.SIZE, "ps")])
LINES = "(SELECT *, row_number() OVER () AS id FROM lineitem)"
q("fn_array_product", f"WITH n AS MATERIALIZED {LINES}, {v.grade_sql('n', 'id', 'l_quantity', v.QUANTITY, 'a')}, {v.grade_sql('n', 'id', 'l_discount', v.DISCOUNT, 'b')} SELECT a.label AS quantity, b.label AS discount, count(*) AS n FROM a JOIN b USING (id) GROUP BY 1, 2", lambda s, sf: products(s, sf))


def products(s, sf):
    """The product of two label sets by array functions and one explode."""
    d = t(s, sf, "lineitem").select(T.cook_value(F.col("l_quantity"), v.QUANTITY).alias("x"), T.cook_value(F.col("l_discount"), v.DISCOUNT).alias("y"))
    pair = F.flatten(F.transform("x", lambda a: F.transform("y", lambda b: F.struct(a["pos"].alias("i"), b["pos"].alias("j")))))
    names = lambda var, c: F.element_at(F.array(*[F.lit(x) for x in var.labels]), c + 1)
    return d.select(F.explode(pair).alias("p")).groupBy(names(v.QUANTITY, F.col("p.i")).alias("quantity"), names(v.DISCOUNT, F.col("p.j")).alias("discount")).agg(F.count("*").alias("n"))


q("fn_mask_decode", f"{PP} SELECT p_partkey, string_agg(label, ',' ORDER BY pos) AS labels FROM ps GROUP BY 1", lambda s, sf: t(s, sf, "part").select("p_partkey", F.array_join(F.transform(T.cook_value(F.col("p_size").cast("double"), v.SIZE), lambda p: F.element_at(F.array(*[F.lit(x) for x in v.SIZE.labels]), p["pos"] + 1)), ",").alias("labels")))
q("fn_map_grades", f"{PP} SELECT p_partkey, round(max(degree), 6) AS best, count(*) AS n FROM ps GROUP BY 1", lambda s, sf: t(s, sf, "part").select("p_partkey", F.map_from_entries(T.cook_value(F.col("p_size").cast("double"), v.SIZE)).alias("m")).select("p_partkey", r6(F.array_max(F.map_values("m"))).alias("best"), F.size("m").cast("long").alias("n")))
q("fn_zip", f"{PP} SELECT p_partkey, label, round(degree, 6) AS degree FROM ps", lambda s, sf: t(s, sf, "part").select("p_partkey", F.explode(F.arrays_zip(F.array(*[F.lit(x) for x in v.SIZE.labels]).alias("label"), F.array(*[membership(F.col("p_size").cast("double"), x) for x in v.SIZE.terms]).alias("degree"))).alias("z")).where("z.degree > 0").select("p_partkey", "z.label", r6("z.degree").alias("degree")))
q("fn_props_json", "SELECT CAST(json_extract(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY 1", lambda s, sf: t(s, sf, "events").groupBy(F.from_json("props", "k int")["k"].alias("k")).agg(F.count("*").alias("n")))

# subqueries and SQL
q("sub_scalar_share", f"{SUP} SELECT segment, label, round(n / (SELECT CAST(sum(n) AS DOUBLE) FROM z), 6) AS share FROM z", lambda s, sf: sql_on(s, "z", zed(s, sf), "SELECT segment, label, round(n / (SELECT cast(sum(n) AS double) FROM {z}), 6) AS share FROM {z}"))
q("sub_exists_peer", "SELECT n_name FROM nation WHERE EXISTS (SELECT 1 FROM customer WHERE c_nationkey = n_nationkey AND c_acctbal > 9900)", lambda s, sf: s.sql("SELECT n_name FROM {n} WHERE EXISTS (SELECT 1 FROM {c} c WHERE c.c_nationkey = n_nationkey AND c.c_acctbal > 9900)", n=t(s, sf, "nation"), c=t(s, sf, "customer")))
q("sub_lateral_labels", f"WITH {CB_SQL} SELECT c_custkey, label FROM cb", lambda s, sf: s.sql("SELECT c_custkey, l.label FROM {c} LATERAL VIEW explode(labels) l AS label", c=v.cb(s, sf).select("c_custkey", F.transform(T.cook_value(F.col("balance"), BALANCE), lambda p: F.element_at(F.array(*[F.lit(x) for x in BALANCE.labels]), p["pos"] + 1)).alias("labels"))))


def sql_on(s, name, df, text):
    return s.sql(text, **{name: df})


MEMBER_TEXT = "CASE WHEN c_acctbal >= 8500 THEN 1.0 WHEN c_acctbal <= 7500 THEN 0.0 ELSE (c_acctbal - 7500) / 1000.0 END"


def view_summary(s, sf):
    """A view in SQL text, summarized: the wealthy part of each segment's leaves."""
    from lingsum.operators.build import build
    from lingsum.operators.hierarchy import label_columns

    view = s.sql("SELECT c_mktsegment AS segment, c_acctbal AS balance FROM {c}", c=t(s, sf, "customer"))
    h = build(view, v.CB, mode="sequential")
    rows = h.leaves().select(*[c[0].alias(a) for a, c in zip(v.CB, label_columns(v.CB), strict=True)], "weight")
    return rows.groupBy("segment").agg(r6(F.sum(F.when(F.col("balance") == "wealthy", F.col("weight")).otherwise(0.0))).alias("wealthy"))


q("sql_view_summary", f"SELECT c_mktsegment AS segment, round(sum({MEMBER_TEXT}), 6) AS wealthy FROM customer GROUP BY 1", view_summary)


# the UDF surface
def udf_pandas_translator(s, sf):
    @F.pandas_udf("array<string>")
    def brand_labels(x: pd.Series) -> pd.Series:
        n = x.str.extract(r"(\d+)")[0].astype(int)
        return n.map(lambda k: ["low"] if k < 25 else ["high"] if k > 35 else ["middle"])

    return t(s, sf, "part").select(F.explode(brand_labels("p_brand")).alias("label")).groupBy("label").agg(F.count("*").alias("n"))


q("udf_pandas_translator", "SELECT CASE WHEN k < 25 THEN 'low' WHEN k > 35 THEN 'high' ELSE 'middle' END AS label, count(*) AS n FROM (SELECT CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INTEGER) AS k FROM part) GROUP BY 1", udf_pandas_translator)


def udaf_intent(s, sf):
    @F.pandas_udf("long")
    def either(x: pd.Series) -> int:
        out = 0
        for m in x:
            out |= int(m)
        return out

    bk = {"balance": BALANCE}
    d = T.with_masks(T.candidates(T.cook(v.cb(s, sf), bk), bk), bk)
    return d.withColumn("m", F.col("masks")[0]).groupBy("segment").agg(either("m").alias("bits"))


q("udaf_intent", f"WITH {CB_SQL} SELECT segment, CAST(bit_or(1 << pos) AS BIGINT) AS bits FROM cb GROUP BY 1", udaf_intent)


def udtf_candidates(s, sf):
    terms = [(x.label, x.a, x.b, x.c, x.d) for x in BALANCE.terms]

    class Labels:
        def eval(self, x: float):
            for label, a, b, c, d in terms:
                g = 0.0 if x <= a else (x - a) / (b - a) if x < b else 1.0 if x <= c else (d - x) / (d - c) if x < d else 0.0
                if g > 0:
                    yield label, g

    name = "balance_labels"
    s.udtf.register(name, F.udtf(Labels, returnType="label string, degree double"))
    return s.sql(f"SELECT c_custkey, l.label, round(l.degree, 6) AS degree FROM {{c}}, LATERAL {name}(balance) l", c=v.cb(s, sf))


q("udtf_candidates", f"WITH {CB_SQL} SELECT c_custkey, label, round(degree, 6) AS degree FROM cb", udtf_candidates)


def udtf_translate(s, sf):
    """A user's translator of any kind of value as a table function: a value to its graded labels, in SQL text."""
    graded = v.PRIORITY.graded

    class Translate:
        def eval(self, x: str):
            yield from graded.get(x, ())

    s.udtf.register("priority_labels", F.udtf(Translate, returnType="label string, degree double"))
    return s.sql("SELECT label, count(*) AS n, round(sum(degree), 4) AS weight FROM {o}, LATERAL priority_labels(o_orderpriority) GROUP BY label", o=t(s, sf, "orders"))


q("udtf_translate", "WITH g(value, label, degree) AS (VALUES " + ", ".join(f"('{x}', '{label}', {degree})" for x, pairs in v.PRIORITY.graded.items() for label, degree in pairs) + ") SELECT label, count(*) AS n, round(sum(CAST(degree AS DOUBLE)), 4) AS weight FROM orders JOIN g ON o_orderpriority = value GROUP BY 1", udtf_translate)
q("m_label_range_pushdown", f"WITH {bk_sql(BALANCE, 'bk')} SELECT c_custkey FROM customer, bk k WHERE k.label = 'comfortable' AND {degree_sql('c_acctbal')} > 0", lambda s, sf: (lambda lo, hi: t(s, sf, "customer").where((F.col("c_acctbal") > lo) & (F.col("c_acctbal") < hi)).select("c_custkey"))(*BALANCE.label_range("comfortable")))
