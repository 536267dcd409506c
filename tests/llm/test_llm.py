"""Operators of the llm folder against brute force, exact round trips and held-out accuracy."""

import base64
import collections
import hashlib
import math
import random
import re
import sys
import zlib
from pathlib import Path

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

sys.path.insert(0, str(Path(__file__).resolve().parents[1]))
from compare import connect, same  # noqa: E402

from lingsum.llm import queries as Q  # noqa: E402
from lingsum.llm import sql as S  # noqa: E402
from lingsum.llm import toxicity as X  # noqa: E402
from lingsum.llm import mixing  # noqa: E402
from lingsum.llm.bpe import Codec, PrefixTable, digests, load_ranks, merged  # noqa: E402
from lingsum.llm.langid import fit, identify  # noqa: E402
from lingsum.llm.mixing import mix, mix_digest, targets  # noqa: E402
from lingsum.llm.neardup import components, near_duplicates  # noqa: E402
from lingsum.llm.pii import digest, mask  # noqa: E402
from lingsum.llm.sharding import place  # noqa: E402
from lingsum.llm.shingles import shingle_sets, words  # noqa: E402
from lingsum.llm.vectors import exact_top, nearest  # noqa: E402

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


@pytest.fixture(scope="module")
def shipped(spark):
    from lingsum.plans.ship import ensure_workers

    ensure_workers(spark)
    return spark


def docs_of(spark, texts, sources=None):
    rows = [(i, t, "en", (sources or ["s"] * len(texts))[i], len(t or "")) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


ODD = [None, "", " \t\n", "x", "a b", "a b", "Ünï cödé 漢字", "word " * 30_000, "z" * 150_000, "a@b.co 1.2.3.4", "a b c d e f g h i j", "a b c d e f g h i j"]


# 1 and 5


@pytest.mark.parametrize("name", ["op1_exact_top_k", "op3_minhash_near_dedup", "op5_nearest_neighbours"])
def test_equals_sql(name, shipped, sf):
    same(Q.queries()[name](shipped, sf), Q.oracle_sql()[name], connect(sf))


def vector_table(spark):
    rng = np.random.default_rng(0)
    rows = [(i, [float(np.float32(x)) for x in rng.normal(size=5)]) for i in range(90)]
    rows += [(i, rows[20][1]) for i in range(90, 130)]  # ties
    rows += [(200, None), (220, [1.0, None, 0.0, 0.0, 0.0]), (240, [float("nan")] * 5), (260, [float("inf")] * 5), (280, [0.0] * 5), (300, [1.0, 2.0]), (320, [3.0, 4.0]), (None, [1.0] * 5), (340, []), (20, rows[20][1]), (360, [1e30] * 5)]
    return rows, spark.createDataFrame([(i, v, "x", i) for i, v in rows], "vec_id long, embedding array<float>, row string, id long")


def brute(rows, every, k, score, ok):
    good = [(i, v) for i, v in rows if i is not None and v is not None and all(x is not None and math.isfinite(np.float32(x)) for x in v) and ok(v)]
    out = []
    for q, a in good:
        if q % every == 0:
            hits = sorted((score(a, b), w) for w, b in good if w != q and len(a) == len(b))[:k]
            out += [(q, r, w, s) for r, (s, w) in enumerate(hits, 1)]
    return sorted(out)


def test_vector_searches_against_brute_force(shipped):
    rows, df = vector_table(shipped)
    low, high = -(2**63), 2**63 - 1
    code = lambda v: [math.floor(64.0 * float(np.float32(x))) for x in v]
    dot = lambda a, b: -min(max(sum(x * y for x, y in zip(code(a), code(b), strict=True)), low), high)
    got = sorted((r.query_id, r["rank"], r.vec_id, -r.score) for r in exact_top(df, 20, 7, base_group=16, query_group=2).collect())
    assert got == brute(rows, 20, 7, dot, lambda v: True)
    far = lambda a, b: math.sqrt(sum((float(np.float32(x)) - float(np.float32(y))) ** 2 for x, y in zip(a, b, strict=True)))
    got = sorted((r.query_id, r["rank"], r.vec_id, r.score) for r in nearest(df, 10, 6, base_group=16, query_group=2).collect())
    want = brute(rows, 10, 6, far, lambda v: any(v))
    assert [g[:3] for g in got] == [w[:3] for w in want]
    assert all(abs(g[3] - w[3]) <= 1e-9 * max(1.0, w[3]) for g, w in zip(got, want, strict=True))


def test_vector_searches_of_empty_table(shipped):
    _, df = vector_table(shipped)
    assert exact_top(df.limit(0)).count() == 0 and nearest(df.limit(0)).count() == 0


# 2


def test_language_is_found_in_held_out_texts(shipped, sf):
    rows = Q.op2_language_id(shipped, sf).join(shipped.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id")
    held = rows.where("held_out").agg(F.avg((F.col("lang") == F.col("lang_pred")).cast("double"))).first()[0]
    assert held >= 0.95
    assert rows.where("score < 0 or score > 1").isEmpty()


def test_language_of_odd_texts(shipped):
    df = docs_of(shipped, [*ODD, "123 456"])
    out = {r.doc_id: r for r in identify(df, fit(df), ["doc_id"]).collect()}
    assert len(out) == len(ODD) + 1
    assert all(out[i].lang_pred == "und" and out[i].score == 0.0 for i in (0, 1, 2, len(ODD)))
    empty = fit(df.where("lang is null"))
    assert {r.lang_pred for r in identify(df, empty, ["doc_id"]).collect()} == {"und"}
    assert identify(df.limit(0), empty, ["doc_id"]).count() == 0


def test_chunks_do_not_change_code_lengths(shipped, monkeypatch):
    from lingsum.llm import langid

    trees = fit(docs_of(shipped, ["the quick brown fox " * 20, "jumps over it " * 30]))
    texts = pa.array(["the fox", "", None, "jumps " * 50, "q"])
    whole = trees.code_lengths(texts)
    monkeypatch.setattr(langid, "CHUNK", 7)
    assert np.allclose(whole, trees.code_lengths(texts))


# 3


def sets_of(texts, width):
    out = []
    for t in texts:
        w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
        out.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else {tuple(w)} if w else set())
    return out


def expected_components(texts, width):
    sets = sets_of(texts, width)
    comp = list(range(len(texts)))
    for i, a in enumerate(sets):
        for j in range(i):
            if a and sets[j] and 100 * len(a & sets[j]) >= 80 * len(a | sets[j]):
                x, y = comp[i], comp[j]
                comp = [min(x, y) if c in (x, y) else c for c in comp]
    return [(i, len(sets[i]), comp[i]) for i in range(len(texts))]


def near_family(seed, n, length, rate):
    rng = random.Random(seed)
    base = [f"w{rng.randint(0, 9999)}" for _ in range(length)]
    return [" ".join(f"n{rng.randint(0, 9999)}" if rng.random() < rate else w for w in base) for _ in range(n)]


@pytest.mark.parametrize("width", [2, 5])
def test_near_duplicates_against_brute_force(shipped, width):
    texts = ODD + near_family(1, 40, 80, 0.02) + near_family(2, 60, 60, 0.06) + near_family(3, 30, 40, 0.1) + ["Same TEXT here now"] * 25
    got = sorted((r.doc_id, r.n_shingles, r.component_id) for r in near_duplicates(docs_of(shipped, texts), width).collect())
    assert got == expected_components(texts, width)


def test_near_duplicates_of_null_ids_and_empty_table(shipped):
    df = shipped.createDataFrame([(None, "a b c"), (1, "a b c"), (1, "a b c"), (2, None)], "doc_id long, text string")
    out = sorted(((r.doc_id or -1), r.component_id, r.kept) for r in near_duplicates(df).collect())
    assert out == [(-1, None, True), (1, 1, True), (1, 1, True), (2, 2, True)]
    assert near_duplicates(df.limit(0)).count() == 0


def test_components_of_a_chain(shipped):
    edges = shipped.createDataFrame([(i, i + 1) for i in range(60)] + [(100, 101)], "a long, b long")
    got = {r.node: r.component for r in components(edges).collect()}
    assert all(got[i] == 0 for i in range(61)) and got[101] == 100


def test_word_hashes_do_not_depend_on_steps(monkeypatch):
    from lingsum.llm import shingles

    texts = pa.array(["Ab c  dd", None, "x" * 50, "", "ab\tC"])
    whole = words(texts)
    monkeypatch.setattr(shingles, "STEP", 5)
    parts = words(texts)
    assert (whole[0] == parts[0]).all() and (whole[1] == parts[1]).all()
    assert whole[0][0] == whole[0][4] and len(set(whole[0].tolist())) == 4
    assert [len(s) for s in shingle_sets(texts, 2)] == [2, 0, 1, 0, 1]


# 4

PATTERN = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def luhn(d):
    return sum(int(c) if i % 2 == 0 else 2 * int(c) - 9 * (c >= "5") for i, c in enumerate(reversed(d))) % 10 == 0


def base(text):
    out = []
    for kind, p in PATTERN.items():
        for m in re.finditer(p, text or ""):
            d = re.sub("[^0-9]", "", m[0])
            if kind == "email" or kind == "ip" and all(int(x) <= 255 for x in m[0].split(".")) or kind == "card" and 16 <= len(d) <= 19 and luhn(d) or kind == "phone" and 8 <= len(d) <= 15:
                out.append(f"{kind}:{m.start()}:{m.end()}")
    return ",".join(out)


TRICKY = ["a@b.com._x@y.org", "1.2.3.4.5.6.7.8 256.1.1.1 001.002.003.0255", "4111 1111 1111 1111 and 4111-1111-1111-1112", "+1 (555) 123-4567. +12 345678901234567890", "ä" * 10 + " q@x.de\n9.9.9.9", "1" * 5000 + "@a.b", "a." * 5000 + "@", "x@" + "a." * 3000 + "b", "+1" + " " * 5000, "5500 0000 0000 0004 4"]


def test_personal_data_against_brute_force(shipped):
    texts = ODD + TRICKY
    for r in digest(docs_of(shipped, texts)).collect():
        want = base(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(want.encode()).hexdigest(), texts[r.doc_id][:80]
        assert r.spans == want
        assert r.n_email == want.count("email") and r.n_ip == want.count("ip") and r.n_card == want.count("card") and r.n_phone == want.count("phone")


def test_contexts_find_unseen_identifiers(shipped):
    good = [f"text {i} kreditkarte 4111 1111 1111 11{n:02d} ende" for i, n in enumerate(range(100)) if luhn("41111111111111%02d" % n)]
    texts = good + ["worte kreditkarte 4111 1111 1111 1112 ende", "die zahl 4111 1111 1111 1114 blieb", "nochmals 4111 1111 1111 1112 hier"]
    out = {r.doc_id: r.spans for r in digest(docs_of(shipped, texts)).collect()}
    # an identifier that contexts give away is found wherever it stands; others are left alone
    assert out[len(good)] == "card:18:37" and out[len(good) + 1] == "" and out[len(good) + 2] == "card:9:28"


def test_contexts_find_other_forms(shipped):
    good = [f"wort {i} telefon +49 30 12345{i:02d} ende" for i in range(12)] + [f"wort mail anna{chr(97 + i)}@example.org bitte" for i in range(12)]
    national = ["anruf telefon (743) 555-3824 ende", "anruf telefon 030 1234567 ende", "die nummer 030 7654321 blieb", "wort mail anna at example.org bitte", "wort mail anna@localhost bitte", "sie traf at home keinen"]
    texts = good + national
    out = [r.spans for r in sorted(digest(docs_of(shipped, texts)).collect(), key=lambda r: r.doc_id)][len(good) :]
    assert out == ["phone:14:28", "phone:14:25", "", "email:10:29", "email:10:24", ""]
    clean = {r.doc_id: r.text for r in mask(docs_of(shipped, texts)).collect()}
    assert clean[len(good)] == "anruf telefon [PHONE] ende" and clean[len(good) + 3] == "wort mail [EMAIL] bitte"


def test_masking(shipped):
    df = docs_of(shipped, ["mail a@b.co, ip 1.2.3.4!", None, "plain", "4111111111111111x"])
    out = {r.doc_id: r.text for r in mask(df).collect()}
    assert out == {0: "mail [EMAIL], ip [IP]!", 1: None, 2: "plain", 3: "[CARD]x"}
    assert mask(df).columns == df.columns


def test_every_language_is_learned(shipped):
    from lingsum.llm.langid import fit

    rows = [(i, f"wort {i}", f"l{i % 70:02d}", "s", 6) for i in range(140)] + [(200, "lang " * 30_000, "zz", "s", 150_000)]
    trees = fit(shipped.createDataFrame(rows, DOCS), key=F.col("doc_id"))
    assert trees.langs == sorted({r[2] for r in rows})


# 6


def test_language_model(shipped, sf):
    docs = {r.doc_id: r.text for r in shipped.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text").collect()}
    lower = lambda t: re.sub("[A-Z]", lambda m: m[0].lower(), t or "")
    tokens = {i: re.findall(r"[^\x20\x09-\x0D]+", lower(t)) + [None] for i, t in docs.items()}
    held = {i: zlib.crc32(str(i).encode()) % 7 == 2 for i in docs}
    c = collections.Counter(w for i, ws in tokens.items() if not held[i] for w in ws)
    n, kinds = sum(c.values()), len(c)
    lm = base_bits = 0.0
    for r in Q.op6_pitman_yor_lm(shipped, sf).collect():
        ws = tokens[r.doc_id]
        assert (r.held_out, r.n_tokens, r.n_known, r.train_tokens) == (held[r.doc_id], len(ws), sum(c[w] > 0 for w in ws), n)
        assert r.base_score == pytest.approx(sum(math.log10((c[w] + 1) / (n + kinds + 1)) for w in ws), rel=1e-9)
        assert r.score < 0
        if r.held_out:
            lm, base_bits = lm + r.score, base_bits + r.base_score
    assert lm > base_bits  # lower perplexity on held-out texts


def test_language_model_of_odd_and_empty_tables(shipped):
    from lingsum.llm.hpylm import perplexity, score_documents

    out = score_documents(docs_of(shipped, ODD))
    rows = {r.doc_id: r for r in out.collect()}
    assert len(rows) == len(ODD) and rows[0].n_tokens == 1 and rows[7].n_tokens == 30_001
    assert perplexity(out).count() <= 2
    assert score_documents(docs_of(shipped, ODD).limit(0)).count() == 0


def test_every_word_is_a_context(shipped):
    from lingsum.llm.hpylm import score_documents

    # 150 pairs with equal counts, more than any short list of common words holds
    pairs = [f"k{i} f{i}" for i in range(150)] * 6
    out = {r.doc_id: r for r in score_documents(docs_of(shipped, pairs + [f"k{i} f{i + 1 if j else i}" for j in (0, 1) for i in range(149)])).collect()}
    held = [i for i in range(900, 1049) if out[i].held_out and out[i + 149].held_out]
    assert held and all(out[i].base_score == pytest.approx(out[i + 149].base_score, abs=0.5) and out[i].score > out[i + 149].score + 1 for i in held)


@pytest.mark.parametrize("split", [1 << 18, 3])
def test_restaurants_hold_the_corpus(shipped, sf, split):
    """Counts of all neighbours against brute force; laws that sum to one, also of contexts in several parts."""
    from lingsum.llm import hpylm as H
    from lingsum.llm.shingles import words

    rng = np.random.default_rng(5)
    texts = [" ".join(f"w{int(x)}" for x in rng.zipf(1.5, int(rng.integers(0, 30))) % 40) for _ in range(120)]
    df = docs_of(shipped, texts).withColumn("train", F.col("doc_id") % 3 != 0)
    chunks = H.saved(H.chunked(df.select("doc_id", "text", "train").coalesce(1)))
    answers = H.saved(H.word_counts(chunks, 4))
    every = collections.Counter((v, w) for i, x in enumerate(texts) if i % 3 for v, w in zip([None, *x.split()], [*x.split(), None], strict=True))
    n, kinds = sum(every.values()), len({w for _, w in every})
    seated = H.saved(H.context_tables(chunks, answers, 4, 4, n, kinds, split))
    unigram = H.saved(H.word_tables(seated, answers, kinds, 4))
    row = chunks.first().asDict()
    p = H.Pairs(row, [r.asDict() for r in answers.collect()], 4, 4, split)
    name = {int(words(pa.array([x]))[0][0]): x for x in {w for x in texts for w in x.split()}} | {int(H.END): None}
    names = [name[int(h)] for h in H.unpack_sorted(row["words"])]
    got_n, got_t, rooms = (np.zeros(len(p.v), np.int64) for _ in range(3))
    for r in seated.where("chunk >= 0").collect():
        own = p.order[p.cuts[r.place] : p.cuts[r.place + 1]]
        _, back = p.contexts(own)
        got_n[own], got_t[own], rooms[own] = H.unpack(r.n), H.unpack(r.t), H.unpack(r.rooms)[back]
    laws = {r.part: r for r in H.word_laws(unigram, answers, 4, kinds, *[int(x) for x in unigram.agg(F.sum("customers"), F.sum("tables") / H.KEPT).first()]).collect()}
    wide = np.concatenate([H.unpack(laws[k].rooms) for k in sorted(laws)])
    for v in set(p.v.tolist()):
        here = p.v == v
        assert {names[w]: k for w, k in zip(p.w[here], got_n[here], strict=True) if k} == {w: k for (u, w), k in every.items() if u == names[v]}
        assert got_n[here].sum() == p.counts[v] and (got_t[here] <= H.KEPT * got_n[here]).all() and ((got_t[here] > 0) == (got_n[here] > 0)).all()
        assert got_t[here].sum() == (wide[v] if p.split[v] > 1 else rooms[here][0])
    assert (split == 3) == (p.split.max() > 1)
    c, t = (np.concatenate([H.unpack(getattr(r, x)) for r in unigram.orderBy("part").collect()]) for x in "ct")
    d, s = H.DISCOUNT[0], H.STRENGTH[0]
    rest = (s + d * t.sum() / H.KEPT) / (c.sum() + s)
    assert (c - d * t / H.KEPT)[c > 0].sum() / (c.sum() + s) + rest == pytest.approx(1.0)


def test_tables_are_drawn_from_their_law():
    """Against all ways to seat a dish's customers, one after the other."""
    from lingsum.llm.hpylm import tables_given

    n, parent, others, d, s = 5, 0.3, 4, 0.6, 1.5
    ways = collections.Counter()

    def seat(left, sizes, weight):
        if not left:
            ways[len(sizes)] += weight
            return
        seat(left - 1, [*sizes, 1], weight * (s + d * (others + len(sizes))) * parent)
        for i, k in enumerate(sizes):
            seat(left - 1, [*sizes[:i], k + 1, *sizes[i + 1 :]], weight * (k - d))

    seat(n, [], 1.0)
    total = sum(ways.values())
    one = np.ones(60_000)
    drawn = np.bincount(tables_given((n * one).astype(int), parent * one, others * one, d, s, np.random.default_rng(0)), minlength=n + 1) / len(one)
    assert drawn[1:] == pytest.approx([ways[t] / total for t in range(1, n + 1)], abs=0.01)
    many = tables_given(np.array([1, 4000, 0]), np.array([0.1, 0.1, 0.1]), np.zeros(3), d, s, np.random.default_rng(0))
    assert many[0] == 1 and many[2] == 0 and 1 < many[1] < 4000


# 7


def test_sharding_equals_sql(shipped, sf):
    got = place(shipped.read.parquet(f"{sf}/documents.parquet")).drop("text_crc32")
    same(got, S.op7(), connect(sf))


def test_sharding_of_odd_rows(shipped):
    df = shipped.createDataFrame([(i % 7 if i % 3 else 1, "t" * (i % 5)) for i in range(300)] + [(None, None)], "doc_id long, text string")
    rows = place(df).collect()
    slots = collections.defaultdict(list)
    for r in rows:
        slots[r.shard].append(r.slot)
        assert r.grown_shard in (r.shard, 24)
    assert len(rows) == 301 and all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert next(r for r in rows if r.doc_id is None).size == 8
    assert place(df.limit(0)).count() == 0


# 8


def test_water_filling(shipped):
    sizes = {"a": 100, "b": 1000, "c": 10, None: 500, "d": 0}
    got = {r.source: r.target for r in targets(shipped.createDataFrame(list(sizes.items()), "source string, source_size long")).collect()}
    order = sorted((k for k in sizes if k is not None)) + [None]
    weight = dict(zip(order, [5, 2, 1, 5, 2], strict=True))
    left, open_, want = 1.5 * sum(sizes.values()), set(sizes), {}
    while open_:
        level = left / sum(weight[k] for k in open_)
        over = {k for k in open_ if weight[k] * level > 2 * sizes[k]}
        for k in over or open_:
            want[k] = 2.0 * sizes[k] if over else weight[k] * level
        left -= sum(want[k] for k in over)
        open_ -= over or open_
    assert got == pytest.approx(want)


def test_mix(shipped, sf):
    df = shipped.read.parquet(f"{sf}/documents.parquet")
    rows = mix_digest(df).join(df.select("doc_id", "source"), "doc_id")
    assert rows.where("taken > 2 * size").isEmpty()
    by = rows.groupBy("source").agg(F.sum("taken").alias("taken"), F.first("target").alias("target"), F.max("size").alias("most"), F.sum("size").alias("size"), F.first("source_size").alias("s")).collect()
    for r in by:
        assert r["size"] == r["s"] and abs(r["taken"] - r["target"]) <= r["most"] / 2 + 1
    key = lambda d: sorted(map(tuple, d.collect()))
    assert key(mix_digest(df)) == key(mix_digest(df.repartition(7)))
    mixed = mix(df)
    assert mixed.columns == df.columns and mixed.count() == rows.where("size > 0").agg(F.sum(F.col("taken") / F.col("size"))).first()[0]


def test_mix_of_odd_rows(shipped):
    df = docs_of(shipped, ODD, ["a", "b", None, "a", "b", "b", None, "a", "c", "c", "d", "d"])
    rows = mix_digest(df).collect()
    assert len(rows) == len(ODD) and all(r.taken <= 2 * r.size for r in rows)
    assert mix_digest(df.limit(0)).count() == 0


# 9


@pytest.fixture(scope="module")
def codec():
    P = pytest.importorskip("lingsum._tokenizer_assets")
    return Codec(load_ranks(P.path("byte_bpe_multi_50k.tiktoken")), P.PATTERN)


def library():
    from lingsum import _tokenizer_assets as P
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path("byte_bpe_multi_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_bpe_equals_the_library(codec):
    rng, own = random.Random(0), library()
    alphabet = [chr(i) for i in range(1, 0x250)] + list(" \t\n\r'sdtll漢字😀٣½² ")
    for _ in range(1500):
        t = "".join(rng.choice(alphabet) for _ in range(rng.randint(0, 40)))
        ids = codec.encode(t)
        assert ids == own.encode_ordinary(t) and codec.decode(ids) == t.encode()


def test_prefix_table_appends_and_edits(codec):
    v, rng = codec.vocabulary, random.Random(1)
    for _ in range(60):
        data = bytes(rng.choice(b"theaningo X1") for _ in range(150))
        table = PrefixTable(v, data[:70])
        table.append(data[70:])
        assert table.tokens() == merged(data, v.ranks)
        a = rng.randint(0, 140)
        b, new = a + rng.randint(0, 9), bytes(rng.choice(b"theX") for _ in range(rng.randint(0, 6)))
        redone = table.replace(a, b, new)
        assert table.last == PrefixTable(v, data[:a] + new + data[b:]).last and redone <= 150 + 6


def test_bpe_query(shipped, sf):
    own = library()
    docs = {r.doc_id: r.text for r in shipped.read.parquet(f"{sf}/documents.parquet").collect()}
    for r in Q.op9_byte_bpe(shipped, sf).collect():
        ids = own.encode_ordinary(docs[r.doc_id] or "")
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256((docs[r.doc_id] or "").encode()).hexdigest()


# 10


def test_toxicity_on_held_out_rows(shipped):
    sf = "/root/testdata/sf0.01"
    rows = Q.op10_toxicity(shipped, sf).join(shipped.read.parquet(f"{sf}/labels.parquet"), "doc_id").where("held_out").collect()
    right = sum(r.predicted == r.toxic for r in rows) / len(rows)
    assert right >= 0.9 and all(0 <= r.score <= 1 for r in rows)


def test_toxicity_of_odd_and_unlabelled_tables(shipped):
    df = docs_of(shipped, ODD)
    labels = shipped.createDataFrame([(0, 1), (0, 0), (3, None), (4, 0), (7, 1)], "doc_id long, toxic int")
    out = X.score(df, X.fit(df, labels), ["doc_id"]).collect()
    assert len(out) == len(ODD) and all(0 <= r.score <= 1 for r in out)
    assert {r.score for r in X.score(df, X.fit(df, labels.limit(0)), ["doc_id"]).collect()} == {0.0}


def test_isotonic_knots_do_not_fall():
    rng = np.random.default_rng(0)
    raw = rng.normal(size=500)
    _, y = X.isotonic(raw, (raw + rng.normal(size=500) > 0).astype(float))
    assert (np.diff(y) >= 0).all()


# the pipeline


def test_pipeline_stages(shipped, tmp_path):
    import corpus_pipeline as P

    sf = "/root/testdata/sf0.001"
    docs = shipped.read.parquet(f"{sf}/documents.parquet")
    columns, before = docs.columns, docs
    for name, stage in P.STAGES:
        stage(shipped, before, sf).write.parquet(f"{tmp_path}/{name}")
        after = shipped.read.parquet(f"{tmp_path}/{name}")
        if name in ("toxicity", "near_dedup", "pii", "mixing"):
            assert after.columns == columns
        if name == "near_dedup":
            texts = [r.text for r in before.orderBy("doc_id").collect()]
            ids = [r.doc_id for r in before.orderBy("doc_id").collect()]
            want = {ids[i] for i, _, c in expected_components(texts, 5) if i == c}
            assert {r.doc_id for r in after.collect()} == want
        if name == "pii":
            assert all(not base(r.text) for r in after.collect()) and after.count() == before.count()
        if name == "bpe":
            assert after.count() == before.count()
        before = after
    assert P.run(shipped, sf).count() == before.count()


# rows and tables of every kind

CLASHING = "size source_size target draw bin reps row score predicted label lang_pred n_tokens node keys bits part chunk words counts key hub crowd component_id kept shard slot law held_out n spans _row _text _base _mentions _toxic_text again".split()


def operators(shipped, sf):
    from lingsum import _tokenizer_assets

    labels = shipped.read.parquet(f"{sf}/labels.parquet")
    bpe = lambda d: digests(d, _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN)
    from lingsum.llm import hpylm, langid, mixing, neardup, pii, sharding, toxicity

    return {
        "language": lambda d: langid.identify(d, langid.fit(d, key=F.col("doc_id")), ["doc_id"]),
        "near copies": neardup.near_duplicates, "personal data": pii.digest, "masking": pii.mask,
        "language model": hpylm.score_documents, "shards": sharding.place, "mixing": mixing.mix_digest, "mixed rows": mixing.mix,
        "bpe": bpe, "toxicity": lambda d: toxicity.score(d, toxicity.fit(d, labels), ["doc_id"]),
    }


@pytest.mark.parametrize("kind", ["nulls and repeats", "clashing columns", "empty"])
def test_every_operator_on(kind, shipped, sf):
    rows = [(i % 9 if i % 4 else None, None if i % 7 == 0 else f"some words {i % 5} here call +49 30 1234567", None if i % 6 == 0 else "en", "s" if i % 5 else None) for i in range(60)]
    df = shipped.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    if kind == "clashing columns":
        df = df.withColumns({c: F.lit(1) for c in CLASHING})
    if kind == "empty":
        df = df.limit(0)
    df = df.persist()
    n = df.count()
    for name, f in operators(shipped, sf).items():
        out = f(df)
        got = out.count()
        if name in ("masking", "mixed rows"):
            assert out.columns == df.columns, name
        assert (got <= 2 * n) if name == "mixed rows" else got == n, name
    df.unpersist()


def test_copies_are_mixed_one_by_one(shipped):
    rows = [(1, "a b c", "x")] * 1000 + [(2, "one two three four", "x"), (3, "k " * 50, "y")]
    got = mixing.mix_digest(shipped.createDataFrame(rows, "doc_id long, text string, source string").repartition(7)).collect()
    x = [r for r in got if r.doc_id < 3]
    assert abs(sum(r.taken for r in x) - x[0].target) <= 3 and max(r.taken // r.size for r in x) == 2


def test_language_against_brute_force():
    """Code lengths of a text from plain dictionaries of contexts."""
    from lingsum.llm.langid import ContextTrees

    samples = {"a": ["abab abba", "babab"], "b": ["cddc cdcd", "dcdc"]}
    trees = ContextTrees(samples, min_context=1)
    for text in ("abba", "cab", "dz", ""):
        got = trees.code_lengths(pa.array([text]))[0]
        for at, lang in enumerate(trees.langs):
            seen = collections.defaultdict(collections.Counter)
            for x in samples[lang]:
                for i, ch in enumerate(x):
                    for k in range(4):
                        seen[tuple(("^^^" + x)[i + 3 - k : i + 3])][ch] += 1
            bits = 0.0
            for i, ch in enumerate(text):
                p = 1.0 / 256
                for k in range(4):
                    here = seen.get(tuple(("^^^" + text)[i + 3 - k : i + 3]))
                    if here:
                        total, kinds = sum(here.values()), len(here)
                        p = here[ch] / (total + kinds) if here[ch] else kinds / (total + kinds) * p
                bits -= math.log2(p)
            assert got[at] == pytest.approx(bits, rel=1e-5), (lang, text)


def test_boosted_trees_against_brute_force():
    """The first tree's root cut against all cuts of all features, and scores against a walk down the trees."""
    from lingsum.llm.toxicity import boost

    rng = np.random.default_rng(0)
    x = rng.integers(0, 6, (200, 3)).astype(float)
    y = ((x[:, 1] > 3) ^ (rng.random(200) < 0.1)).astype(float)
    forest = boost(x, y, rounds=3, depth=2)
    p = y.mean()
    best = max(((lambda l, r: (l[0] ** 2 / (l[1] + 1) + r[0] ** 2 / (r[1] + 1), j, c))(*[((y[m] - p).sum(), p * (1 - p) * m.sum()) for m in (x[:, j] < c, x[:, j] >= c)]) for j in range(3) for c in range(1, 6)))
    feature, cut, _ = forest.trees[0]
    assert (feature[0], forest.edges[feature[0]][cut[0]]) == (best[1], best[2])
    for row, raw in zip(x, forest.raw(x), strict=True):
        score = forest.base
        for feature, cut, value in forest.trees:
            at = 0
            for _ in range(2):
                at = 2 * at + 1 + (np.searchsorted(forest.edges[feature[at]], row[feature[at]], side="right") > cut[at])
            score += value[at]
        assert raw == pytest.approx(score)


def test_huge_and_repeated_vectors(shipped):
    from lingsum.llm.vectors import exact_top, nearest

    rows = [(i % 4, [float(i), 1e200 if i == 5 else 1.0]) for i in range(12)]
    df = shipped.createDataFrame(rows, "vec_id long, embedding array<double>")
    assert exact_top(df, every=2, k=3).groupBy("query_id", "rank").count().where("count <> 3").isEmpty()  # three rows of each id, none its own
    assert exact_top(df, every=2, k=3).count() == 18
    assert nearest(df, every=2, k=4).count() == 24
