"""Personal data in whole texts: fixed patterns, and contexts learned from what they find.

Base: e-mail addresses, IPv4 addresses, payment cards and telephone numbers by pattern and check.
Method: every run of words with a digit or an at sign is a mention, and so are spelled-out addresses
(name at host.domain); a mention that holds a base match is a seed of that kind.  The words left and right of mentions are lexical patterns.  Over the graph of
patterns and mentions Spark alternates two scores: a pattern's, the share of its distinct mentions
that are of one kind, and a mention's, the chance that not all its patterns err.  Mentions that reach
``ACCEPT`` and can be of the kind (``plausible``) join it and count in the next round.

Only DataFrame functions run here.  Matches and their places are taken in the row itself: the
pieces between matches have lengths, and running sums of lengths are places in code points.

Defined cases: a null text is the empty one; a pattern's matches that fail its check are dropped and
not tried again; rows that repeat are each done; an empty table gives no rows; further columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from lingsum.llm.common import by_class, saved

KINDS = ("email", "ip", "card", "phone")
# The same languages as the plain forms, written so that no text makes matching quadratic: runs are
# possessive, and a match begins at the start of its run or where the last match ended.
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++(?:\.[0-9]++){3}",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: A cheap test that a text can have a match at all.
HINTS = {"email": r"@[A-Za-z0-9-]", "ip": r"[0-9]\.[0-9]", "card": r"[0-9][\x20-]?[0-9][\x20-]?[0-9][\x20-]?[0-9]", "phone": r"\+[0-9]"}
MENTION = r"(?<!\S)(?:[\p{L}\p{N}._%+-]++\x20[(\[]?at[)\]]?\x20[\p{L}\p{N}.-]++(?:\x20[(\[]?dot[)\]]?\x20[\p{L}\p{N}-]++)?+|(?=\S*[0-9@])\S++(?:\x20(?=\S*[0-9@])\S++){0,5}+)"
#: A cheap test that a text can have a mention at all.
MENTIONED = r"[0-9@]|\x20[(\[]?at[)\]]?\x20"
#: Rounds, distinct seeds that a pattern needs, pattern score kept, mention score accepted.
ROUNDS, SUPPORT, CONFIDENT, ACCEPT = 3, 3, 0.7, 0.85


def check(kind: str, match: Column) -> Column:
    if kind == "email":
        return F.lit(True)
    if kind == "ip":
        parts = F.split(match, r"\.")
        return F.forall(parts, lambda p: F.regexp_replace(p, "^0+", "").rlike(r"^(?:[0-9]{0,2}|1[0-9]{2}|2[0-4][0-9]|25[0-5])$"))
    digits = F.regexp_replace(match, "[^0-9]", "")
    if kind == "phone":
        return F.length(digits).between(8, 15)
    each = F.transform(F.split(F.reverse(digits), ""), lambda d, i: F.when(i % 2 == 0, d.cast("int")).when(d.cast("int") >= 5, 2 * d.cast("int") - 9).otherwise(2 * d.cast("int")))
    luhn = F.aggregate(F.filter(each, lambda d: d.isNotNull()), F.lit(0), lambda a, d: a + d)
    return F.when(F.length(digits).between(16, 19), luhn % 10 == 0).otherwise(F.lit(False))


def plausible(core: Column) -> Column:
    """Numbers of the kinds that a mention can be of, by its signs and digit count; contexts decide among them."""
    digits = F.length(F.regexp_replace(core, "[^0-9]", ""))
    plain = core.rlike(r"^[0-9\x20()+./-]+$")
    email = core.contains("@") | core.rlike(r"(?i)\x20[(\[]?at[)\]]?\x20")
    parts = F.size(F.split(core, r"[.]"))
    tests = {"email": email, "ip": core.rlike(r"^[0-9.]+$") & (parts == 4), "card": plain & digits.between(12, 19), "phone": plain & digits.between(6, 15)}
    return F.filter(F.array(*[F.when(tests[k], F.lit(i)) for i, k in enumerate(KINDS)]), lambda x: x.isNotNull())


def _let(value: Column, body) -> Column:
    """``body`` of a value that is computed once."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def running(numbers: Column, fold=lambda a, b: a + b, block: int = 64) -> Column:
    """Running sums (or another fold) of an array of ints, by blocks: its cost is the length times a block at most."""
    zero = F.lit(0)
    heads = F.transform(F.sequence(zero, F.greatest(F.ceil(F.size(numbers) / float(block)).cast("int") - 1, zero)), lambda b: F.aggregate(F.slice(numbers, b * block + 1, block), zero, fold))
    # one number per block and the sum before it: few, so that growing an array does no harm
    starts = F.aggregate(heads, F.struct(zero.alias("at"), F.expr("cast(array() as array<int>)").alias("out")), lambda acc, h: F.struct(fold(acc["at"], h).alias("at"), F.concat(acc["out"], F.array(acc["at"])).alias("out")), lambda acc: acc["out"])
    at = lambda i: F.floor(i / float(block)).cast("int")
    return _let(starts, lambda s: F.transform(numbers, lambda _, i: fold(F.get(s, at(i)), F.aggregate(F.slice(numbers, at(i) * block + 1, i % block + 1), zero, fold))))


def matches(text: Column, pattern: str) -> Column:
    """All matches with their places: array of (start, end, match, word before, word after)."""
    hit = F.regexp_extract_all(text, F.lit(pattern), 0)
    gaps = F.split(text, pattern, -1)
    flat = lambda c: F.translate(c, "\t\n\x0b\x0c\r", "     ")

    def placed(p: Column) -> Column:
        steps = F.transform(p["hit"], lambda m, i: F.length(F.get(p["gaps"], i)) + F.length(m))
        found = lambda stops: F.transform(p["hit"], lambda m, i: F.struct(
            (F.get(stops, i) - F.length(m)).alias("start"), F.get(stops, i).alias("stop"), m.alias("m"),
            F.substring_index(F.rtrim(flat(F.get(p["gaps"], i))), " ", -1).alias("before"), F.substring_index(F.ltrim(flat(F.get(p["gaps"], i + 1))), " ", 1).alias("after"),
        ))
        return _let(_let(steps, lambda s: running(s)), found)

    return _let(F.struct(hit.alias("hit"), gaps.alias("gaps")), placed)


def _spans_of(text: Column, kind: str, number: int) -> Column:
    found = F.filter(matches(text, PATTERNS[kind]), lambda x: check(kind, x["m"]))
    return F.transform(found, lambda x: F.struct(F.lit(number).alias("kind"), x["start"].alias("start"), x["stop"].alias("stop")))


def _of_kind(spans: str, number: int) -> Column:
    return F.size(F.filter(spans, lambda b: b["kind"] == number)).cast("long")


def base_spans(text: Column) -> Column:
    """array of (kind number, start, end), by kind, then start."""
    none = F.expr("cast(array() as array<struct<kind:int,start:int,stop:int>>)")
    out = none
    for i, kind in enumerate(KINDS):
        out = F.concat(out, F.when(text.rlike(HINTS[kind]), _spans_of(text, kind, i)).otherwise(none))
    return out


def scan(df: DataFrame, text: str, keep: list[str]) -> DataFrame:
    """Each row's number, kept columns, base spans and mentions."""
    body = F.coalesce(F.col(text), F.lit(""))
    none = F.expr("cast(array() as array<struct<start:int,stop:int,m:string,before:string,after:string>>)")
    rows = df.select(*keep, body.alias("_text"))
    return rows.select(F.monotonically_increasing_id().alias("_row"), *keep, "_text", base_spans(F.col("_text")).alias("_base"), F.when(F.col("_text").rlike(MENTIONED), matches(F.col("_text"), MENTION)).otherwise(none).alias("_mentions"))


def mentions(scanned: DataFrame) -> DataFrame:
    """One row per mention: its place without outer signs, text, shape (the kinds it can be of), context and seed kind."""
    rows = scanned.select("_row", "_base", F.explode("_mentions").alias("x"))
    lead = F.length(F.regexp_extract(F.col("x.m"), r"^(?:(?!\([0-9]{1,6}\).*[\p{L}\p{N}])[^\p{L}\p{N}+])*+", 0))
    core = F.regexp_extract(F.col("x.m"), r"(?:\([0-9]{1,6}\)(?=.*[\p{L}\p{N}])|[\p{L}\p{N}+])(?:.*[\p{L}\p{N}])?", 0)
    kind = F.filter("_base", lambda b: (b["start"] < F.col("x.stop")) & (b["stop"] > F.col("x.start")))
    shape = F.array_join(plausible(core), ",")
    word = lambda c: F.regexp_replace(F.lower(c), r"[^\p{L}]+", "")
    return rows.select(
        "_row", (F.col("x.start") + lead).alias("start"), (F.col("x.start") + lead + F.length(core)).alias("stop"), F.xxhash64(F.lower(core)).alias("what"), shape.alias("shape"),
        F.concat(F.lit("<"), word(F.col("x.before"))).alias("left"), F.concat(F.lit(">"), word(F.col("x.after"))).alias("right"), F.get(kind, F.lit(0))["kind"].alias("seed"),
    ).where(F.length(core) > 0)


def discover(found: DataFrame, rounds: int = ROUNDS, support: int = SUPPORT, confident: float = CONFIDENT, accept: float = ACCEPT) -> DataFrame:
    """what, shape, kind of mentions that patterns assign to a kind and that are no seeds."""
    edges = found.select("what", "shape", "seed", F.explode(F.array("left", "right")).alias("pattern")).where(F.length("pattern") > 1)
    edges = saved(edges.groupBy("pattern", "what", "shape").agg(F.max("seed").alias("kind")))
    learned = edges.sparkSession.createDataFrame([], "what long, shape string, kind int")
    for _ in range(rounds):
        counts = [F.count_if(F.col("kind") == i).alias(f"k{i}") for i in range(len(KINDS))]
        by_pattern = edges.groupBy("pattern").agg(F.count("*").alias("all"), *counts)
        best = F.greatest(*[F.struct(F.col(f"k{i}").alias("n"), F.lit(i).alias("kind")) for i in range(len(KINDS))])
        strong = by_pattern.select("pattern", "all", best.alias("b")).select("pattern", F.col("b.kind").alias("to"), F.col("b.n").alias("n"), (F.col("b.n") / (F.col("all") + 1.0)).alias("score"), "all")
        strong = saved(strong.where((F.col("n") >= support) & (F.col("score") >= confident)).drop("n"))
        open_ = edges.where("kind is null").drop("kind")
        met = by_class(open_, strong, ["pattern"], "all")
        met = met.groupBy("what", "shape", "to").agg((1.0 - F.exp(F.sum(F.log(1.0 - F.col("score") + 1e-9)))).alias("score")).where(F.col("score") >= accept)
        met = met.where(F.array_contains(F.split("shape", ","), F.col("to").cast("string")))
        fresh = saved(met.groupBy("what", "shape").agg(F.max(F.struct("score", "to"))["to"].alias("kind")))
        if fresh.isEmpty():
            break
        learned = saved(learned.unionByName(fresh))
        degree = edges.where("kind is null").groupBy("what", "shape").agg(F.count("*").alias("n"))
        told = by_class(edges.where("kind is null").drop("kind"), saved(fresh.join(degree, ["what", "shape"])), ["what", "shape"], "n")
        rest = edges.join(told.select("pattern", "what", "shape"), ["pattern", "what", "shape"], "left_anti")
        edges = saved(rest.unionByName(told.select(*rest.columns)))
    return learned


def added_spans(scanned: DataFrame) -> DataFrame:
    """_row and its added spans as array of (kind number, start, end); only rows that have some."""
    found = mentions(scanned)
    learned = discover(found)
    times = found.where("seed is null").groupBy("what", "shape").agg(F.count("*").alias("n"))
    told = saved(learned.join(times, ["what", "shape"]))
    hits = by_class(found.where("seed is null").select("_row", "start", "stop", "what", "shape"), told, ["what", "shape"], "n")
    return hits.groupBy("_row").agg(F.collect_list(F.struct("kind", "start", "stop")).alias("_added"))


def spelled(spans: Column) -> Column:
    names = F.array(*[F.lit(k) for k in KINDS])
    return F.array_join(F.transform(F.array_sort(spans), lambda s: F.concat_ws(":", F.element_at(names, s["kind"] + 1), s["start"].cast("string"), s["stop"].cast("string"))), ",")


def digest(df: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, the four base counts, base_sha256 and spans of every whole text."""
    scanned = saved(scan(df.select(F.col(doc_id).alias("doc_id"), F.col(text).alias("text")), "text", ["doc_id"]).drop("_text"))
    added = added_spans(scanned)
    rows = scanned.drop("_mentions").join(added, "_row", "left")
    none = F.expr("cast(array() as array<struct<kind:int,start:int,stop:int>>)")
    every = F.concat("_base", F.coalesce("_added", none))
    counts = [_of_kind("_base", i).alias(f"n_{k}") for i, k in enumerate(KINDS)]
    return rows.select("doc_id", *counts, F.sha2(spelled(F.col("_base")).cast("binary"), 256).alias("base_sha256"), spelled(every).alias("spans"))


def mask(df: DataFrame, text: str = "text") -> DataFrame:
    """The table with every span of its texts replaced by the kind's name in brackets; null texts stay null."""
    names = [c for c in df.columns if c != text]
    keyed = df.select(*[F.col(c).alias(f"_c{i}") for i, c in enumerate(names)], F.col(text).alias("_t"), F.xxhash64(F.coalesce(F.col(text), F.lit(""))).alias("_h"), F.length(text).alias("_n"))
    scanned = saved(scan(keyed.select("_h", "_n", "_t").where(F.col("_t").rlike(MENTIONED)), "_t", ["_h", "_n"]).drop("_text"))
    added = saved(added_spans(scanned).join(scanned.select("_row", "_h", "_n"), "_row").groupBy("_h", "_n").agg(F.first("_added").alias("_added")))
    none = F.expr("cast(array() as array<struct<kind:int,start:int,stop:int>>)")
    if added.isEmpty():
        keyed = keyed.withColumn("_added", none)
    else:
        keyed = keyed.join(added, ["_h", "_n"], "left").withColumn("_added", F.coalesce("_added", none))
    body = F.col("_t")
    spans = F.array_sort(F.transform(F.concat(base_spans(body), F.col("_added")), lambda s: F.struct(s["start"].alias("start"), s["stop"].alias("stop"), s["kind"].alias("kind"))))
    label = F.array(*[F.lit(f"[{k.upper()}]") for k in KINDS])

    def cleaned(s: Column) -> Column:
        """Pieces between spans and labels, joined once; a span that begins in an earlier one only lengthens it."""
        reached = running(F.transform(s, lambda x: x["stop"]), lambda a, b: F.greatest(a, b))

        def joined(r: Column) -> Column:
            before = lambda i: F.coalesce(F.when(i > 0, F.get(r, i - 1)), F.lit(0))
            piece = lambda x, i: F.when(x["start"] >= before(i), F.concat(F.substring(body, before(i) + 1, x["start"] - before(i)), F.element_at(label, x["kind"] + 1))).otherwise(F.lit(""))
            return F.concat(F.array_join(F.transform(s, piece), ""), F.substring(body, F.coalesce(F.element_at(r, -1), F.lit(0)) + 1, F.length(body)))

        return _let(reached, joined)

    clean = F.when(F.size(spans) == 0, body).otherwise(_let(spans, cleaned))
    masked = F.when(body.rlike(MENTIONED), clean).otherwise(body)
    columns = {c: F.col(f"_c{i}") for i, c in enumerate(names)} | {text: masked}
    return keyed.select(*[columns[c].alias(c) for c in df.columns])
