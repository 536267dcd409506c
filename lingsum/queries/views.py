"""Vocabularies and workload views over the given tables, for Spark, and the same views in SQL."""

from __future__ import annotations

import functools
from collections import OrderedDict
from dataclasses import replace

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from lingsum.functions.vocabulary import INF, TRANSLATORS, Nominal, Taxonomy, Trapezoid, Variable, register_translator


def variable(name: str, ends: str) -> Variable:
    """Labels and the flanks between them: ``label lo hi label lo hi ... label``."""
    parts, terms, before = ends.split(), [], (-INF, -INF)
    for i in range(0, len(parts), 3):
        after = (float(parts[i + 1]), float(parts[i + 2])) if i + 2 < len(parts) else (INF, INF)
        terms.append(Trapezoid(parts[i], *before, *after))
        before = after
    return Variable(name, tuple(terms))


# fixed values: the vocabularies of the workloads
BALANCE = variable("balance", "overdrawn -250 250 low 1500 2500 moderate 4500 5500 comfortable 7500 8500 wealthy")
SPEND = variable("spend", "negligible 5e5 8e5 modest 1.6e6 2e6 solid 2.8e6 3.2e6 heavy 4.2e6 4.6e6 exceptional")
ORDERS = variable("orders", "rare 4 6 occasional 8 10 regular 12 14 frequent")
MEAN = variable("mean_order", "small 190e3 220e3 medium 270e3 300e3 large")
QUANTITY = variable("quantity", "few 10 14 some 24 28 many 38 42 bulk")
DISCOUNT = variable("discount", "none 0 0.02 slight 0.04 0.06 notable 0.08 0.10 deep")
SIZE = variable("size", "tiny 8 12 small 20 24 medium 34 38 large")
VALUE = variable("value", "trifling 5 10 small 30 40 medium 90 120 large 220 260 extreme")
CHARS = variable("n_chars", "terse 200 400 short 900 1200 medium 2500 3000 long 6000 7000 very_long")
PROPORTION = variable("proportion", "few .1 .2 some .35 .45 half .55 .65 most .85 .95 nearly_all")
INCOME = variable("income", "none 10000 15000 miserable 20000 26000 modest 36000 42000 reasonable 59000 66000 comfortable")
PRIORITY = Nominal("priority", ("pressing", "normal", "relaxed"), {"1-URGENT": (("pressing", 1.0),), "2-HIGH": (("pressing", 0.7), ("normal", 0.3)), "3-MEDIUM": (("normal", 1.0),), "4-NOT SPECIFIED": (("normal", 0.5), ("relaxed", 0.5)), "5-LOW": (("relaxed", 1.0),)})
SEGMENT = Nominal("segment", ("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY"))
TYPES = Nominal("p_type", ("ECONOMY", "LARGE", "MEDIUM", "PROMO", "SMALL", "STANDARD"))
EVENT = Nominal("event_type", ("click", "error", "purchase", "signup", "view"))
BAND = Nominal("band", ("0", "1", "2", "3"))
LANG = Nominal("lang", ("de", "en", "es", "fr"))
FLAG = ("0", "1")
TYPE_LINE = Taxonomy("p_type", ({"ECONOMY": "range_line", "STANDARD": "range_line", "PROMO": "range_line", "SMALL": "size_line", "MEDIUM": "size_line", "LARGE": "size_line"},))

CB = {"segment": SEGMENT, "balance": BALANCE}
EV = {"event_type": EVENT, "band": BAND, "value": VALUE}
DL = {"lang": LANG, "quality": Nominal("quality", FLAG), "toxic": Nominal("toxic", FLAG), "n_chars": CHARS}
W1 = ("p_type", "segment", "priority", "region", "disc", "line")


def t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def stamp(spark: SparkSession, path: str) -> tuple:
    """Length and time of a file, or of a folder's files, by Spark's own file systems."""
    here = spark._jvm.org.apache.hadoop.fs.Path(path)
    system = here.getFileSystem(spark._jsc.hadoopConfiguration())
    return tuple((x.getPath().getName(), x.getLen(), x.getModificationTime()) for x in system.listStatus(here))


def remembered(*tables: str, most: int = 8):
    """Keep what a function of (session, folder) made of the named tables until one of them is written anew."""

    def wrap(f):
        held: OrderedDict = OrderedDict()

        @functools.wraps(f)
        def run(spark: SparkSession, sf: str):
            key = (f.__name__, spark.sparkContext.applicationId, sf, *(stamp(spark, f"{sf}/{n}.parquet") for n in tables))
            if key not in held:
                held[key] = f(spark, sf)
                while len(held) > most:
                    held.popitem(last=False)
            held.move_to_end(key)
            return held[key]

        return run

    return wrap


STAR_TABLES = ("lineitem", "orders", "customer", "nation", "region", "part")
PROFILE_TABLES = ("orders", "customer", "nation", "region")


def with_places(df: DataFrame, keys: list, parts: list[Column], name: str = "pos") -> DataFrame:
    """Rows with their place in the order of ``keys``, counted per part so that no task sorts all rows.

    ``parts`` are columns that agree with the order (equal or rising along it) and take few values.
    """
    names = [f"_part{i}" for i in range(len(parts))]
    rows = df.withColumns(dict(zip(names, parts, strict=True)))
    counts = rows.groupBy(*names).agg(F.count("*").alias("_n"))
    before = Window.orderBy(*names).rowsBetween(Window.unboundedPreceding, -1)  # over parts, not rows
    offsets = counts.select(*names, F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_before"))
    place = F.row_number().over(Window.partitionBy(*names).orderBy(*keys)) - 1
    return rows.withColumn("_at", place).join(F.broadcast(offsets), names).withColumn(name, F.col("_at") + F.col("_before")).drop("_at", "_before", *names)


def slices(df: DataFrame, key: str, n: int) -> Column:
    """The number of the slice of a numeric key's range, cut at approximate quantiles."""
    cuts = df.agg(F.percentile_approx(key, [i / n for i in range(1, n)], 1000)).first()[0] or []
    return F.size(F.filter(F.array(*[F.lit(c) for c in sorted(set(cuts))]), lambda x: x < F.col(key))) if cuts else F.lit(0)


@remembered("region", most=64)
def _regions(spark: SparkSession, sf: str) -> tuple[str, ...]:
    return tuple(r[0] for r in t(spark, sf, "region").select("r_name").distinct().orderBy("r_name").collect())


def regions(spark: SparkSession, sf: str) -> Nominal:
    return Nominal("region", _regions(spark, sf))


def cb(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "customer").selectExpr("c_custkey", "c_mktsegment as segment", "c_acctbal as balance")


def cbr(spark: SparkSession, sf: str) -> DataFrame:
    """Customers with region, segment and balance."""
    c = t(spark, sf, "customer").join(F.broadcast(t(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    return c.selectExpr("c_custkey", "r_name as region", "n_name as nation", "c_mktsegment as segment", "c_acctbal as balance")


def cp(spark: SparkSession, sf: str) -> DataFrame:
    """Customer profiles of customers that have orders."""
    o = t(spark, sf, "orders").groupBy(F.col("o_custkey").alias("c_custkey")).agg(F.count("*").cast("double").alias("orders"), F.sum(F.col("o_totalprice").cast("decimal(18,2)")).cast("double").alias("spend"))
    return cbr(spark, sf).join(o, "c_custkey").withColumn("mean_order", F.col("spend") / F.col("orders"))


def cp_faulty(spark: SparkSession, sf: str) -> DataFrame:
    """Profiles with faults: balances that are missing, and balances outside their range."""
    odd = F.when(F.col("c_custkey") % 37 == 0, F.lit(None).cast("double")).when(F.col("c_custkey") % 53 == 0, F.lit(-99999.0))
    return cp(spark, sf).withColumn("balance", odd.when(F.lit(True), F.col("balance")))


def cp_faulty_bk(spark: SparkSession, sf: str) -> dict:
    return cp_bk(spark, sf) | {"balance": replace(BALANCE, low=-1000.0, high=10_000.0)}


def cp_bk(spark: SparkSession, sf: str) -> dict:
    return {"region": regions(spark, sf), "segment": SEGMENT, "balance": BALANCE, "orders": ORDERS, "spend": SPEND, "mean_order": MEAN}


def star(spark: SparkSession, sf: str) -> DataFrame:
    """Line items with their order, customer, region and part; dimensions are left to the size-based broadcast."""
    li = t(spark, sf, "lineitem")
    o = t(spark, sf, "orders").select("o_orderkey", "o_custkey", "o_orderpriority")
    c = cbr(spark, sf).select("c_custkey", "region", "segment")
    p = t(spark, sf, "part").select("p_partkey", "p_type")
    placed = o.join(c, F.col("o_custkey") == F.col("c_custkey"))  # first, so that line items are dealt out by order only
    return li.join(placed, F.col("l_orderkey") == F.col("o_orderkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))


def w1(spark: SparkSession, sf: str, numbered: bool = False) -> DataFrame:
    keys = ["l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"]
    out = star(spark, sf).select(*keys, "p_type", "segment", F.col("o_orderpriority").alias("priority"), "region", F.round(F.col("l_discount") * 100).cast("int").alias("disc"), F.col("l_linenumber").alias("line"))
    if numbered:
        out = with_places(out, keys, [slices(t(spark, sf, "lineitem"), "l_orderkey", 4 * spark.sparkContext.defaultParallelism)])
    return out


def w1_bk(spark: SparkSession, sf: str) -> dict:
    return {"p_type": TYPES, "segment": SEGMENT, "priority": Nominal("priority", tuple(PRIORITY.graded)), "region": regions(spark, sf), "disc": Nominal("disc", tuple(map(str, range(11)))), "line": Nominal("line", tuple(map(str, range(1, 8))))}


def w1b(spark: SparkSession, sf: str) -> DataFrame:
    """The star workload's eleven attributes: nearly every row has a combination of its own."""
    sup = t(spark, sf, "supplier").join(F.broadcast(t(spark, sf, "nation")), F.col("s_nationkey") == F.col("n_nationkey")).join(F.broadcast(t(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey")).select("s_suppkey", F.col("r_name").alias("sup"))
    d = star(spark, sf).join(sup, F.col("l_suppkey") == F.col("s_suppkey"))
    whole = lambda c: c.cast("int")
    return d.select(
        "p_type", "segment", F.col("o_orderpriority").alias("priority"), "region", whole(F.round(F.col("l_discount") * 100)).alias("disc"), F.col("l_linenumber").alias("line"), "sup",
        whole(F.round(F.col("l_tax") * 100)).alias("tax"), whole(F.floor((F.col("l_quantity") - 1) / 5)).alias("quantity"), whole(F.least(F.floor(F.col("l_extendedprice") / 10500), F.lit(15))).alias("price"), F.year("l_shipdate").alias("year"),
    )


def w1b_bk(spark: SparkSession, sf: str) -> dict:
    """Years and bands are counted; the widest range of the tables is taken."""
    numbers = lambda name, low, high: Nominal(name, tuple(map(str, range(low, high + 1))))
    years = t(spark, sf, "lineitem").agg(F.min(F.year("l_shipdate")), F.max(F.year("l_shipdate"))).first()
    return w1_bk(spark, sf) | {"sup": Nominal("sup", _regions(spark, sf)), "tax": numbers("tax", 0, 10), "quantity": numbers("quantity", 0, 11), "price": numbers("price", 0, 15), "year": numbers("year", *years)}


def em(spark: SparkSession, sf: str) -> tuple[DataFrame, dict]:
    """Vectors as labels: three components cut in three, and the class."""
    cut = lambda x: [(0, F.when(x <= -0.05, 1.0).otherwise(0.0)), (1, F.when((x > -0.05) & (x <= 0.05), 1.0).otherwise(0.0)), (2, F.when(x > 0.05, 1.0).otherwise(0.0))]
    register_translator("three_way_cut", ("low", "mid", "high"), cut)
    bk = {f"d{i}": TRANSLATORS["three_way_cut"] for i in range(3)} | {"label": Nominal("label", tuple(map(str, range(10))))}
    return t(spark, sf, "embeddings").select("vec_id", *[F.col("embedding")[i].cast("float").alias(f"d{i}") for i in range(3)], F.col("label").cast("string").alias("label")), bk


def ev(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "events").select("event_id", "user_id", "event_type", F.col("ts").cast("timestamp").alias("ts"), F.floor(F.hour("ts") / 6).cast("string").alias("band"), "value", "props")


def dl(spark: SparkSession, sf: str) -> DataFrame:
    return t(spark, sf, "documents").join(t(spark, sf, "labels"), "doc_id").select("doc_id", "lang", F.col("quality").cast("string").alias("quality"), F.col("toxic").cast("string").alias("toxic"), F.col("n_chars").cast("double").alias("n_chars"))


# the same views in SQL


def bk_sql(v: Variable, name: str) -> str:
    num = lambda x: f"'{x}'::DOUBLE" if x in (INF, -INF) else f"{x!r}::DOUBLE"
    rows = ", ".join(f"({i}, '{x.label}', {num(x.a)}, {num(x.b)}, {num(x.c)}, {num(x.d)})" for i, x in enumerate(v.terms))
    return f"{name}(pos, label, a, b, c, d) AS (VALUES {rows})"


def degree_sql(x: str, k: str = "k") -> str:
    return f"(CASE WHEN {x} <= {k}.a THEN 0.0 WHEN {x} < {k}.b THEN ({x} - {k}.a) / ({k}.b - {k}.a) WHEN {x} <= {k}.c THEN 1.0 WHEN {x} < {k}.d THEN ({k}.d - {x}) / ({k}.d - {k}.c) ELSE 0.0 END)"


def grade_sql(view: str, keys: str, x: str, v: Variable, name: str) -> str:
    """CTEs ``bk_name`` and ``name``: keys, label, pos, degree of every label with degree above 0."""
    return f"{bk_sql(v, 'bk_' + name)}, {name} AS (SELECT {keys}, k.label, k.pos, {degree_sql(x)} AS degree FROM {view}, bk_{name} k WHERE {degree_sql(x)} > 0)"


CB_SQL = grade_sql("customer", "c_custkey, c_mktsegment AS segment", "c_acctbal", BALANCE, "cb")
CBR_SQL = grade_sql("(SELECT c.*, r_name AS region, n_name AS nation FROM customer c JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)", "c_custkey, c_mktsegment AS segment, region, nation", "c_acctbal", BALANCE, "cbr")
PROFILE_SQL = """profile AS (SELECT c_custkey, r_name AS region, n_name AS nation, c_mktsegment AS segment, c_acctbal AS balance, orders, spend, spend / orders AS mean_order
  FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
  JOIN (SELECT o_custkey, CAST(count(*) AS DOUBLE) AS orders, CAST(sum(CAST(o_totalprice AS DECIMAL(18,2))) AS DOUBLE) AS spend FROM orders GROUP BY 1) ON o_custkey = c_custkey)"""
CP_SQL = ", ".join([PROFILE_SQL, *[grade_sql("profile", "c_custkey", x, v, f"g_{x}") for x, v in (("balance", BALANCE), ("orders", ORDERS), ("spend", SPEND), ("mean_order", MEAN))]]) + """,
cp AS (SELECT p.c_custkey, p.region, p.nation, p.segment, b.label AS balance, o.label AS orders, s.label AS spend, m.label AS mean_order, b.degree * o.degree * s.degree * m.degree AS share
  FROM profile p JOIN g_balance b USING (c_custkey) JOIN g_orders o USING (c_custkey) JOIN g_spend s USING (c_custkey) JOIN g_mean_order m USING (c_custkey))"""
STAR_SQL = """star AS (SELECT l.*, o_orderpriority, o_custkey, c_mktsegment, r_name, p_type FROM lineitem l JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
  JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey),
w1 AS (SELECT p_type, c_mktsegment AS segment, o_orderpriority AS priority, r_name AS region, CAST(round(l_discount * 100) AS INTEGER) AS disc, l_linenumber AS line,
  row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey) - 1 AS pos FROM star)"""
EV_SQL = grade_sql("(SELECT *, CAST(hour(ts) // 6 AS VARCHAR) AS band FROM events)", "event_id, user_id, event_type, band, ts", "value", VALUE, "ev")
DL_SQL = grade_sql("(SELECT d.doc_id, d.lang, CAST(quality AS VARCHAR) AS quality, CAST(toxic AS VARCHAR) AS toxic, CAST(n_chars AS DOUBLE) AS n FROM documents d JOIN labels l ON l.doc_id = d.doc_id)", "doc_id, lang, quality, toxic", "n", CHARS, "dl")
