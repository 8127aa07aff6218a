"""Encoding, counting, sharding, PII and toxicity: against the libraries, brute force, round trips and held-out rows."""

import base64
import hashlib
import random
import re
import zlib
from itertools import product

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F

P = pytest.importorskip("hotcell._tokenizer_assets")

from hotcell.llm import bpe, hilbert, pii, token_counts, toxicity  # noqa: E402
from hotcell.llm.common import fresh_path  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"
ODD = [(1, None, None, None, None), (2, "", "en", "s", 0), (None, "no id", "en", "s", 5), (3, "tie tie", "en", "s", 7), (3, "tie tie", "en", "s", 7), (4, "é ñ 日本 🙂\x00\t\n x" * 40, "de", None, 9), (5, "a" * 60_000, "en", "t", 60_000), (6, "<|endoftext|> it's 123", "en", "s", 3)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, SCHEMA)


@pytest.fixture(scope="module")
def codec():
    return bpe.Codec(bpe.read_vocabulary(P.path(bpe.VOCABULARY)), P.PATTERN)


@pytest.fixture(scope="module")
def library():
    import tiktoken

    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(P.path(bpe.VOCABULARY), "rb"))}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


@settings(max_examples=300, deadline=None)
@given(st.text(max_size=80))
def test_ids_are_those_of_the_library(codec, library, text):
    ids = codec.encode(text)
    assert ids == library.encode_ordinary(text)
    assert codec.decode(ids) == text.encode()


def test_op1_rows(spark, odd, library):
    got = sorted(map(tuple, bpe.encode(odd, bpe.read_vocabulary(P.path(bpe.VOCABULARY)), P.PATTERN).collect()), key=repr)
    want = []
    for i, t, *_ in ODD:
        ids = library.encode_ordinary(t or "")
        want.append((i, len(ids), hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()))
    assert got == sorted(want, key=repr)


def test_op1_round_trip_through_ids(spark, odd):
    v = bpe.read_vocabulary(P.path(bpe.VOCABULARY))
    back = bpe.decode(bpe.encode(odd, v, P.PATTERN, with_ids=True), v, P.PATTERN)
    assert sorted((r[0], r[1]) for r in back.collect() if r[0]) == sorted((i, t or "") for i, t, *_ in ODD if i)


def test_op8_counts_and_cache(spark, odd):
    from tokenizers import Tokenizer

    lib = Tokenizer.from_file(P.path(token_counts.VOCABULARY))
    cache = fresh_path(spark, "cache")
    for _ in range(2):
        got = sorted(map(tuple, token_counts.count_tokens(odd, P.path(token_counts.VOCABULARY), cache).collect()), key=repr)
        want = [(i, len((t or "").encode()), n := len(lib.encode(t or "", add_special_tokens=False).ids), n > 1024) for i, t, *_ in ODD]
        assert got == sorted(want, key=repr)
        assert spark.read.parquet(cache).count() == len({t or "" for _, t, *_ in ODD})  # the second run adds nothing


@pytest.mark.parametrize("bits,dims", list(product((1, 2, 3), (2, 3))))
def test_hilbert_curve_visits_neighbours(bits, dims):
    points = sorted(product(range(1 << bits), repeat=dims), key=lambda p: hilbert.hilbert_index(p, bits))
    assert [hilbert.hilbert_index(p, bits) for p in points] == list(range(len(points)))
    assert all(sum(abs(a - b) for a, b in zip(p, q)) == 1 for p, q in zip(points, points[1:]))


def test_op3_law(spark, sf, odd):
    for docs in (spark.read.parquet(f"{sf}/documents.parquet"), odd, odd.where("false")):
        rows = hilbert.shard_rows(docs).collect()
        want = {(i, len((t or "").encode()) + 8, zlib.crc32((t or "").encode()) if t is not None else 0) for i, t in docs.select("doc_id", "text").collect()}
        assert {(r.doc_id, r["size"], r.text_crc32) for r in rows} == want and len(rows) == docs.count()
        by = {}
        for r in rows:
            by.setdefault(r.shard, []).append(r.slot)
        assert all(sorted(s) == list(range(len(s))) for s in by.values()) and set(by) <= set(range(24))
        if len(rows) >= 24:
            assert len(by) == 24 and max(map(len, by.values())) - min(map(len, by.values())) <= 1


def test_op3_order_is_that_of_the_curve(spark, sf, odd):
    for docs in (spark.read.parquet(f"{sf}/documents.parquet"), odd):
        bounds = hilbert.cuts(docs)
        lead = lambda x: None if x is None else int.from_bytes(x.encode()[:7].ljust(7, b"\0"), "big")
        want = []
        for r in docs.collect():
            values = (lead(r.source), lead(r.lang), None if r.text is None else len(r.text.encode()), r.doc_id)
            point = tuple(0 if v is None else 1 + sum(v > b for b in own) for v, own in zip(values, bounds))
            want.append(((hilbert.hilbert_index(point, hilbert.BITS)), r.doc_id))
        rows = sorted(hilbert.shard_rows(docs).collect(), key=lambda r: (r.shard, r.slot))
        assert [r.curve for r in rows] == sorted(c for c, _ in want)
        assert sorted((r.curve, r.doc_id is None, r.doc_id or 0) for r in rows) == sorted((c, i is None, i or 0) for c, i in want)


def test_op3_writes_whole_shards(spark, sf, odd, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    same = docs.limit(1).crossJoin(spark.range(240).select()).unionByName(docs)  # one row 240 times more
    for n, table in enumerate((same, odd.withColumn("slot", F.lit("own")).withColumn("text_crc32", F.lit(1)), odd.where("false"))):
        hilbert.write_shards(table, str(tmp_path / f"shards{n}"))
        if n == 2:
            continue
        back = spark.read.parquet(str(tmp_path / f"shards{n}"))
        own = [c for c in table.columns if c != "slot"]
        assert sorted(map(repr, back.select(*own).collect())) == sorted(map(repr, table.select(*own).collect()))
        sizes = back.groupBy("shard").agg(F.count("*").alias("n"), F.countDistinct("slot").alias("s")).collect()
        assert all(r.n == r.s for r in sizes) and max(r.n for r in sizes) - min(r.n for r in sizes) <= 1
        assert len(sizes) == min(24, table.count())


def test_op3_files_are_pruned_on_each_dimension(spark, sf, tmp_path):
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    hilbert.write_shards(docs, str(tmp_path / "shards"))
    back = spark.read.parquet(str(tmp_path / "shards")).withColumn("len", F.octet_length("text"))
    ranges = back.groupBy("shard").agg(*(f(c).alias(f"{n}_{c}") for c in ("source", "lang", "len", "doc_id") for n, f in (("lo", F.min), ("hi", F.max)))).collect()
    for c in ("source", "lang", "len", "doc_id"):
        values = sorted(r[0] for r in back.select(c).collect())
        skipped = [sum(not r[f"lo_{c}"] <= v <= r[f"hi_{c}"] for r in ranges) for v in (values[len(values) // 10], values[-len(values) // 10])]
        assert max(skipped) >= len(ranges) // 3, (c, skipped)


PATTERNS = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def brute(text):
    out = []
    for kind, p in PATTERNS.items():
        for m in re.finditer(p, text):
            digits = re.sub(r"\D", "", m.group())
            ok = {"email": lambda: True, "ip": lambda: all(int(x) <= 255 for x in m.group().split(".")), "card": lambda: 12 <= len(digits) <= 19 and pii.luhn(digits), "phone": lambda: 9 <= len(digits) <= 15}[kind]()
            if ok:
                out.append((kind, *m.span()))
    return sorted(out, key=lambda s: (s[1], pii.KINDS.index(s[0])))


def test_op6_base_spans_by_fuzz():
    rng = random.Random(3)
    for _ in range(5000):
        text = "".join(rng.choice("a1.@+ -()5%9") for _ in range(rng.randint(0, 40)))
        assert pii.base_spans(text) == brute(text)


def test_op6_long_runs_take_linear_time():
    for text in ("1" * 200_000, "a" * 200_000, "1." * 100_000, "@" * 100_000, "+1" * 50_000, "x@" * 50_000):
        pii.base_spans(text)


def test_op6_field_finds_held_out_spans_and_keeps_base(spark, odd):
    field = pii.train(pii.small_table())
    held = pii.small_table(seed=99, size=150)
    found = pii.added_spans(field, [t for t, _ in held], [[]] * len(held))
    right = sum(len(set(a) & set(s)) for a, (_, s) in zip(found, held))
    total, wrong = sum(len(s) for _, s in held), sum(len(set(a) - set(s)) for a, (_, s) in zip(found, held))
    assert right > 0.9 * total and wrong < 0.05 * total
    docs = spark.createDataFrame([(1, "mail a.b@c.org or 10.0.0.1, +1 (456) 555-2186; 4111111111111111"), (2, None), (3, "write jo (at) mail (dot) com")], "doc_id long, text string")
    got = {r.doc_id: r for r in pii.find(docs).collect()}
    assert (got[1].n_email, got[1].n_ip, got[1].n_phone, got[1].n_card) == (1, 1, 1, 1)
    assert pii.listed(brute(docs.where("doc_id = 1").first().text)) in got[1].spans and got[2].spans == ""
    assert "email" in got[3].spans and got[3].n_email == 0
    assert pii.find(odd).count() == len(ODD)


def test_op6_spelt_out_addresses_and_long_lines():
    field = pii.train(pii.small_table())
    texts = ["write to bob at example.com now", "meet me at noon. bring a dot", "jo (at) mail (dot) com"]
    found = pii.added_spans(field, texts, [[]] * 3)
    assert [[t[a:b] for _, a, b in x] for t, x in zip(texts, found)] == [["bob at example.com"], [], ["jo (at) mail (dot) com"]]
    words = ["word"] * 30_000  # one line, read in pieces
    for k in range(100, 30_000, 977):
        words[k : k + 3] = ["bob", "at", "example.com"]
    line = " ".join(words)
    spans = pii.added_spans(field, [line], [[]])[0]
    assert [line[a:b] for _, a, b in spans] == ["bob at example.com"] * len(range(100, 30_000, 977))


def test_op7_kernel_matches_its_definition():
    import numpy as np

    def weights(word):
        out, codes = {}, toxicity.matrix([word])[0][0]
        for i, a, b in product(range(toxicity.WIDE), range(1, toxicity.SPAN), range(1, toxicity.SPAN)):
            if a + b < toxicity.SPAN and i + a + b < len(codes) and codes[i] and codes[i + a] and codes[i + a + b]:
                u = (codes[i], codes[i + a], codes[i + a + b])
                out[u] = out.get(u, 0) + toxicity.DECAY ** (a + b - 2)
        return out

    for word in ("idiot", "i-d-i-o-t", "banana", "aaaaaaa", "xy", "42", ""):
        m, _ = toxicity.matrix([word])
        want = weights(word)
        assert np.isclose(toxicity.norms(m)[0] ** 2, sum(w * w for w in want.values()))
        table = np.random.default_rng(1).normal(size=toxicity.CODES**3)
        table[0] = 0
        assert np.isclose(toxicity.dots(m, table)[0], sum(w * table[(u[0] * 64 + u[1]) * 64 + u[2]] for u, w in want.items()))
        assert toxicity.least_norms(m)[0] <= toxicity.norms(m)[0] + 1e-9


def test_op7_decisions_are_those_of_the_kernel_matrix():
    import numpy as np

    def features(word):
        codes, out = [toxicity.MARK, *(toxicity._codes[ord(c)] for c in word)], {}
        for i, a, b in product(range(len(codes)), range(1, toxicity.SPAN), range(1, toxicity.SPAN)):
            if a + b < toxicity.SPAN and i + a + b < len(codes) and codes[i] and codes[i + a] and codes[i + a + b]:
                u = (codes[i], codes[i + a], codes[i + a + b])
                out[u] = out.get(u, 0) + toxicity.DECAY ** (a + b - 2)
        return out

    def kernel(x, y):
        x, y = features(x), features(y)
        norm = (sum(v * v for v in x.values()) * sum(v * v for v in y.values())) ** 0.5
        return sum(v * y.get(u, 0) for u, v in x.items()) / norm if norm else 0.0

    landmarks = ["idiot", "stupid", "ention", "thereon", "the", "moron"]
    words = ["idiot", "id-iot", "idiots", "therein", "a", "monitor", "42", ""]
    own = np.array([[kernel(x, y) for y in landmarks] for x in landmarks])
    value, vector = np.linalg.eigh(own)
    nystrom = toxicity.Nystrom(landmarks)
    w = np.random.default_rng(3).normal(size=nystrom.project.shape[1])
    alpha = nystrom.project @ w
    want = np.array([[kernel(x, y) for y in landmarks] for x in words]) @ alpha
    assert np.allclose(nystrom.project.T @ own @ nystrom.project, np.eye(len(w)), atol=1e-3)
    machine = nystrom.machine(w, 0.1)
    got = machine.decisions(words)
    assert np.allclose(got, np.maximum(toxicity.FLOOR, np.where([bool(features(x)) for x in words], want + 0.1, -9)), atol=1e-4)


@pytest.fixture(scope="module")
def trained():
    rng = random.Random(5)
    syllables = ["ther", "in", "on", "ea", "st", "ly", "nd", "re", "ha", "ing"]
    word = lambda: "".join(rng.choice(syllables) for _ in range(rng.randint(1, 3)))
    texts = lambda n, bad: [" ".join([word() for _ in range(30)] + ([rng.choice(["idiot", "stupid", "moron"])] if bad else [])) for _ in range(n)]
    clean, toxic = texts(150, False), texts(120, True)
    return toxicity.train(clean[:100] + toxic[:80], [0] * 100 + [1] * 80), clean[100:], toxic[80:]


def test_op7_held_out_and_disguised(trained):
    machine, clean, toxic = trained
    scorer = toxicity.Scorer(machine)
    assert (scorer(clean) < toxicity.THRESHOLD).all() and (scorer(toxic) >= toxicity.THRESHOLD).all()
    assert (scorer(["you i-d-i-o-t", "s t u p i d", "iddiot", "an idiot" + " x" * 5]) >= toxicity.THRESHOLD).all()
    assert (scorer(["", "12 34", "reston"]) < toxicity.THRESHOLD).all()


def test_op7_rows(spark, odd, trained):
    out = toxicity.score(odd, trained[0], ["doc_id"])
    assert out.count() == len(ODD) and out.where("score < 0 OR score > 1 OR score IS NULL").isEmpty()
    assert toxicity.score(odd, None, ["doc_id"]).where("score <> 0").isEmpty()
    labels = spark.createDataFrame([], "doc_id long, quality int, toxic int")
    assert toxicity.learn(odd, labels) is None
    kept = toxicity.score(odd, trained[0], odd.columns, keep_below=0.7).select(*odd.columns)
    assert kept.schema.names == odd.columns and kept.count() == len(ODD)
    assert odd.select(toxicity.remainder(F.lit(7)).alias("r")).first().r == zlib.crc32(b"7") % 3
