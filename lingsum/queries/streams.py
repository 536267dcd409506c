"""Streaming queries: what they emit equals the batch result, or is checked in SQL."""

from __future__ import annotations

from pyspark.sql import functions as F

from lingsum.operators import translate as T
from lingsum.operators.build import Options
from lingsum.queries import views as v
from lingsum.queries.registry import query
from lingsum.queries.relational import scratch
from lingsum.queries.views import EV_SQL, t
from lingsum.streaming import events as S

BK = {"event_type": v.EVENT, "value": v.VALUE}
r6 = lambda c: F.round(c, 6)


def files(s, sf, n=5, extra=None):
    """The events as n files in order of time (and an extra file)."""
    path = scratch(s)
    e = t(s, sf, "events")
    total = e.count()
    for i in range(n):
        part = e.where(f"event_id * {n} >= {i} * {total} and event_id * {n} < {i + 1} * {total}")
        part.coalesce(1).write.mode("append").parquet(path)
    if extra is not None:
        extra(e).coalesce(1).write.mode("append").parquet(path)
    return path, e.schema


#: Rows of a file of a stream whose state must not grow with the table, where the table has more than a few files of them.
FILE_ROWS = 200_000


def files_by_time(s, sf, close):
    """The events as files that follow each other in time; the last two hold one event each, ``close`` after all others.

    By these the watermark passes every other event, so that what waits for it is emitted.
    """
    e = t(s, sf, "events")
    n = max(5, -(-e.count() // FILE_ROWS))
    parts, path = scratch(s), scratch(s)
    rows = e.withColumn("_at", F.unix_micros(F.col("ts").cast("timestamp")))
    # the slices are written at once, and then one after another: a stream takes files by their age
    rows.withColumn("_part", v.slices(rows, "_at", n)).drop("_at").write.partitionBy("_part").parquet(parts)
    sliced = s.read.schema(f"{e._jdf.schema().toDDL()}, _part int").parquet(parts)
    found = sorted(r[0] for r in sliced.select("_part").distinct().collect())  # a row per file
    end = e.orderBy(F.desc("ts")).limit(1).withColumn("ts", F.col("ts") + F.expr(f"interval {close}"))
    for part in [*[sliced.where(F.col("_part") == i).drop("_part") for i in found], end, end]:
        part.coalesce(1).write.mode("append").parquet(path)
    return path, e.schema


def stream(s, sf, **options):
    path, schema = files(s, sf, **options)
    return S.source(s, path, schema)


@query("st_translate", f"WITH {EV_SQL} SELECT event_id, event_type, label, round(degree, 6) AS share FROM ev")
def st_translate(s, sf):
    out = S.run_to_table(S.translated(stream(s, sf).select("event_id", "ts", *BK), BK), scratch(s))
    return T.labels(out, BK).select("event_id", "event_type", F.col("value").alias("label"), r6("share").alias("share"))



@query("st_tumbling", f"WITH {EV_SQL} SELECT CAST(day(ts) AS INTEGER) AS day, event_type, label, count(*) AS n_cand, round(sum(degree), 5) AS weight FROM ev GROUP BY 1, 2, 3")
def st_tumbling(s, sf):
    out = S.run_to_table(S.windowed_cells(stream(s, sf), BK, "1 day"), scratch(s), "complete")
    return T.labels(out.select(F.dayofmonth("w.start").alias("day"), "p_event_type", "p_value", "n_cand", F.round("weight", 5).alias("weight")), BK).select("day", "event_type", F.col("value").alias("label"), "n_cand", "weight")


@query("st_sliding", f"WITH {EV_SQL}, x AS (SELECT CAST(floor(epoch(ts)) AS BIGINT) // 43200 AS h, * FROM ev) SELECT h * 43200 + d * 43200 AS start, event_type, label, count(*) AS n_cand FROM x, (VALUES (0), (-1)) k(d) GROUP BY ALL")
def st_sliding(s, sf):
    out = S.run_to_table(S.windowed_cells(stream(s, sf), BK, "1 day", "12 hours"), scratch(s), "complete")
    return T.labels(out.select(F.unix_timestamp("w.start").alias("start"), "p_event_type", "p_value", "n_cand"), BK).select("start", "event_type", F.col("value").alias("label"), "n_cand")


@query("st_session", "WITH g AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) < INTERVAL 6 HOUR THEN 0 ELSE 1 END AS f FROM events), k AS (SELECT user_id, ts, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS sid FROM g) SELECT user_id, CAST(floor(epoch(min(ts))) AS BIGINT) AS start, count(*) AS n FROM k GROUP BY user_id, sid")
def st_session(s, sf):
    """Sessions are emitted to files as they end, so neither the state nor the driver holds all of them."""
    d = S.source(s, *files_by_time(s, sf, "2 days")).withWatermark("ts", "1 hour").groupBy(F.session_window("ts", "6 hours").alias("w"), "user_id").agg(F.count("*").alias("n"), F.min("ts").alias("first"))
    return S.run_to_table(d, scratch(s)).select("user_id", F.unix_timestamp("first").alias("start"), "n")


@query("st_dedup", "SELECT event_id FROM events")
def st_dedup(s, sf):
    d = stream(s, sf, extra=lambda e: e.where("event_id % 50 = 3")).withWatermark("ts", "60 days").dropDuplicatesWithinWatermark(["event_id"])
    return S.run_to_table(d.select("event_id"), scratch(s))


@query("st_late")
def st_late(s, sf):
    """Rows behind the watermark: some events come again at the end with times long past."""
    d = stream(s, sf, n=4, extra=lambda e: e.where("event_id % 100 = 7 and ts < timestamp'2024-01-10'"))
    out = S.run_to_table(S.windowed_cells(d, BK, "1 day", late="2 days"), scratch(s))
    return out.agg(F.sum("n_cand").alias("counted"), F.countDistinct("w").alias("windows"))


@query("st_static_join", "SELECT event_id, c_mktsegment AS segment FROM events JOIN customer ON c_custkey = user_id")
def st_static_join(s, sf):
    c = t(s, sf, "customer").select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))
    return S.run_to_table(stream(s, sf).join(c, "user_id").select("event_id", "segment"), scratch(s))


@query("st_stream_join", "SELECT a.event_id AS click, b.event_id AS purchase FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR")
def st_stream_join(s, sf):
    path, schema = files(s, sf)
    clicks = S.source(s, path, schema).where("event_type = 'click'").select(F.col("event_id").alias("click"), F.col("user_id").alias("u"), F.col("ts").alias("at")).withWatermark("at", "1 day")
    buys = S.source(s, path, schema).where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", "ts").withWatermark("ts", "1 day")
    j = clicks.join(buys, F.expr("u = user_id and ts >= at and ts <= at + interval 1 hour"))
    return S.run_to_table(j.select("click", "purchase"), scratch(s))


CELLS = f"WITH {EV_SQL} SELECT event_type, label, count(*) AS n_cand, round(sum(degree), 5) AS weight FROM ev GROUP BY 1, 2"


def _named(cells):
    return T.labels(cells, BK).select("event_type", F.col("value").alias("label"), "n_cand", F.round("weight", 5).alias("weight"))


@query("st_known_cells", CELLS)
def st_known_cells(s, sf):
    return _named(S.maintain(stream(s, sf).select("ts", *BK), BK, scratch(s)))


@query("st_hierarchy", f"WITH {EV_SQL} SELECT event_type, label, round(sum(degree), 5) AS weight FROM ev GROUP BY 1, 2")
def st_hierarchy(s, sf):
    """A hierarchy into which every micro-batch inserts its cells; its leaves are the batch cells."""
    from lingsum.operators.hierarchy import label_columns

    h, _ = S.maintain_hierarchy(stream(s, sf).select("ts", *BK), BK, scratch(s), Options(max_children=6))
    return h.leaves().select(*label_columns(BK), "weight").select(F.col("event_type")[0].alias("event_type"), F.col("value")[0].alias("label"), F.round("weight", 5).alias("weight"))


@query("st_delete", f"WITH {EV_SQL} SELECT event_type, label, count(*) AS n_cand, round(sum(degree), 5) AS weight FROM ev WHERE event_id % 10 <> 0 GROUP BY 1, 2")
def st_delete(s, sf):
    """The cells of the stream less those of a stream of deletions."""
    added = S.maintain(stream(s, sf).select("ts", *BK), BK, scratch(s))
    gone = S.maintain(stream(s, sf).where("event_id % 10 = 0").select("ts", *BK), BK, scratch(s), sign=-1)
    keys = [f"p_{a}" for a in BK]
    return _named(added.unionByName(gone).groupBy(*keys).agg(F.sum("weight").alias("weight"), F.sum("n_cand").alias("n_cand")).where("n_cand > 0"))
