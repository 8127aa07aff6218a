"""Line dedup, near-dedup, repeated passages, decontamination and the pipeline against brute force on small fixtures."""

import random
import re
from collections import Counter

import duckdb
import numpy as np
import pytest

pytest.importorskip("hotcell._tokenizer_assets")

from hotcell.llm import components, decontaminate, embeddings, line_dedup, near_copies, simhash, suffix_dedup  # noqa: E402

SCHEMA = "doc_id long, text string, lang string, source string, n_chars long"


def frame(spark, rows):
    return spark.createDataFrame([(i, t, "en", "s", len(t or "")) for i, t in rows], SCHEMA)


def prose(seed=1, n=60):
    """Documents with copies, near copies, shared passages, frequent words and odd rows."""
    rng = random.Random(seed)
    rare = ["w%d" % k for k in range(400)]
    word = lambda: rng.choice(["the", "of", "and", "to", "in"]) if rng.random() < 0.4 else rng.choice(rare)
    line = lambda k: " ".join(word() for _ in range(k))
    shared = line(70)
    docs = []
    for i in range(n):
        text = "\n".join(line(rng.choice((1, 3, 4, 5, 8, 12, 14, 16, 30, 60, 120))) for _ in range(rng.randint(1, 6)))
        if i % 7 == 3:
            text += "\n" + line(4) + " " + shared + " " + line(3)
        if i % 5 == 4:
            ws = docs[rng.randrange(len(docs))][1].split(" ")
            for _ in range(rng.randint(0, 3)):
                ws[rng.randrange(len(ws))] = word()
            text = " ".join(ws)
        docs.append((i, text))
    return docs + [(n, ""), (n + 1, None), (n + 2, "\n\n  \n"), (n + 3, docs[0][1]), (n + 4, "x" * 30_000)]


def components_of(n, pairs):
    root = list(range(n))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in pairs:
        a, b = find(a), find(b)
        root[max(a, b)] = min(a, b)
    return [find(i) for i in range(n)]


@pytest.mark.parametrize("seed", [1, 2])
def test_op2_brute_force(spark, seed):
    docs = prose(seed)
    lines = [(i, k, frozenset(x for x in s.split(" ") if x)) for i, t in docs if t is not None for k, s in enumerate(t.split("\n"))]
    want = Counter()
    gone = set()
    for n, (i, k, s) in enumerate(lines):
        if s and any(t and 9 * len(s & t) >= 4 * (len(s) + len(t)) for _, _, t in lines[:n]):
            gone.add((i, k))
            want[i] += 1
    got = {r.doc_id: r for r in line_dedup.dedup_lines(frame(spark, docs)).collect()}
    assert len(got) == len(docs)
    for i, t in docs:
        assert got[i].n_removed == want[i]
        assert got[i].text == (None if t is None else "\n".join(s for k, s in enumerate(t.split("\n")) if (i, k) not in gone))


def test_op2_busy_keys_give_the_same(spark, monkeypatch):
    docs = prose(1)
    found = []
    for most in (line_dedup.MOST, 2):
        monkeypatch.setattr(line_dedup, "MOST", most)
        monkeypatch.setattr(line_dedup, "LAGS", 2)
        found.append(sorted((repr(r.doc_id), r.text or "", r.n_removed) for r in line_dedup.dedup_lines(frame(spark, docs)).collect()))
    assert found[0] == found[1] and sum(r[2] for r in found[0]) > 20


def test_op2_counted_keys_grow_with_the_classes_only(spark):
    from pyspark.sql import functions as F

    docs = frame(spark, prose(1)).selectExpr("doc_id AS doc", "xxhash64(text) AS th", "text")
    for copies in (1, 50):  # copies make every word frequent, but they are no more classes
        lines = line_dedup.keyed_lines(docs.crossJoin(spark.range(copies).withColumnRenamed("id", "copy")))
        assert "calm" not in lines.columns
        classes = lines.groupBy("d1", "d2").agg(*(F.first(c).alias(c) for c in ("n", "sig", "single", "paired")))
        keys = line_dedup._keys(classes)
        assert keys.columns == ["k", "i", "c", "n", "sig"]  # a pair's order is read later
        given = classes.selectExpr("coalesce(size(single), 0) + coalesce(size(paired), 0) AS n").where("n > 0").agg(F.sum("n")).first()[0]
        assert keys.count() == given > 0
    busy = line_dedup._busy(keys.crossJoin(spark.range(line_dedup.MOST + 1)))
    assert busy.count() == keys.select("k").distinct().count()
    assert line_dedup._busy(keys.dropDuplicates(["k"])) is None


def test_op2_texts_are_exchanged_alike_at_every_size(spark, monkeypatch):
    """The lines that grow with the input are joined with the texts in one way, whether they are few or many."""
    docs = frame(spark, [(i, f"a{i % 7} b c d e f g h i\nj k l m n o p q r s{i % 5}") for i in range(20)])
    kind, hints = type(docs), []
    hint = kind.hint
    monkeypatch.setattr(kind, "hint", lambda self, name, *rest: (hints.append(name), hint(self, name, *rest))[1])
    removed = {}
    for few in (0, line_dedup.FEW):
        monkeypatch.setattr(line_dedup, "FEW", few)
        removed[few] = sorted((r.doc_id, r.text) for r in line_dedup.dedup_lines(docs).collect())
    assert removed[0] == removed[few] and sum(len(t.split("\n")) for _, t in removed[0] if t) == 2
    assert set(hints) == {"shuffle_hash"}


def test_op2_odd_tables(spark):
    empty = spark.createDataFrame([], SCHEMA)
    assert line_dedup.dedup_lines(empty).count() == 0
    twice = frame(spark, [(1, "a b c d e"), (1, "a b c d e"), (None, "a b c d e"), (2, "a b c d e f")]).selectExpr("*", "1 AS gone", "2 AS th")
    got = sorted((r.doc_id, r.text) for r in line_dedup.dedup_lines(twice).collect() if r.doc_id)
    assert got == [(1, ""), (1, ""), (2, "")]  # the row without an id comes first


def test_op2_near_copies_on_null_and_repeated_ids(spark):
    rng = random.Random(11)
    docs = []
    for k in range(60):  # one-line documents whose near copies have the same id (or none) and line number
        ws = ["v%d" % rng.randrange(3000) for _ in range(rng.choice((10, 14, 20, 40)))]
        docs += [(None if k % 2 else k, " ".join(ws)), (None if k % 2 else k, " ".join([*ws[:-1], "other%d" % k]))]
    keyed = frame(spark, docs).selectExpr("doc_id", "text", "xxhash64(text) AS th").collect()
    rows = sorted((-(2**63) if r.doc_id is None else r.doc_id, r.th, r.text) for r in keyed)
    sets = [frozenset(t.split(" ")) for _, _, t in rows]
    gone = {rows[n][2] for n in range(len(rows)) if any(9 * len(sets[n] & t) >= 4 * (len(sets[n]) + len(t)) for t in sets[:n])}
    assert len(gone) == 60
    got = line_dedup.dedup_lines(frame(spark, docs)).collect()
    assert sorted(r.text for r in got) == sorted("" if t in gone else t for _, t in docs)


def test_op5_brute_force(spark):
    from xxhash import xxh64_intdigest

    docs = prose(3, 50)
    prints = []
    for _, t in docs:
        low = "".join(c.lower() if "A" <= c <= "Z" else c for c in t or "")
        ws = re.findall(r"[^\x20\x09-\x0D]+", low)
        sh = [" ".join(ws[k : k + 4]) for k in range(len(ws) - 3)] if len(ws) >= 4 else [" ".join(ws)] * bool(ws)
        hs = [xxh64_intdigest(s.encode(), 42) for s in sh]
        prints.append(sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)))
    pairs = [(i, j) for i in range(len(docs)) for j in range(i) if (prints[i] ^ prints[j]).bit_count() <= 4]
    comp = components_of(len(docs), pairs)
    got = simhash.near_duplicates(frame(spark, docs), 4, 4)
    assert sorted((r.doc_id, r.fp & (1 << 64) - 1, r.component_id) for r in got.collect()) == [(docs[i][0], prints[i], docs[comp[i]][0]) for i in range(len(docs))]


def test_op5_tiles_and_odd_rows(spark):
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 63, 40, dtype=np.int64)
    near = base[:20] ^ (np.int64(1) << rng.integers(0, 60, 20))
    fps = np.unique(np.concatenate([base, near]))
    pairs = [(i, j) for i in range(len(fps)) for j in range(i) if (int(fps[i]) ^ int(fps[j])).bit_count() <= 3]
    want = components_of(len(fps), pairs)
    classes = spark.createDataFrame([(int(f),) for f in fps], "fp long")
    found = {r.node: r.component for r in components.components(simhash.links(classes, 3, tile=2)).collect()}
    assert [found.get(int(f), int(f)) for f in fps] == [int(fps[w]) for w in want]
    odd = spark.createDataFrame([(None, "a b"), (4, "a b"), (4, "a b"), (5, None)], "doc_id long, text string")
    assert sorted((r.doc_id or 0, r.component_id) for r in simhash.near_duplicates(odd, 4, 4).collect()) == [(0, 4), (4, 4), (4, 4), (5, 5)]
    assert simhash.near_duplicates(odd.where("false"), 4, 4).count() == 0


def test_components_of_a_long_path(spark):
    path = spark.range(1, 60).selectExpr("id AS v", "id + 1 AS m")
    assert {r.component for r in components.components(path).collect()} == {1}


def test_op4_brute_force(spark):
    rng = np.random.default_rng(4)
    base = rng.normal(size=(40, 16))
    x = np.concatenate([base, base[:25] + rng.normal(size=(25, 16)) * 0.08, base[:5], base[:5] * 3]).astype(np.float32)
    label = [int(k) % 2 if k % 9 else None for k in range(len(x))]
    rows = [(k, [float(v) for v in x[k]], label[k]) for k in range(len(x))]
    rows += [(100, None, 1), (101, [0.0] * 16, 1), (102, [float("nan")] * 16, 1), (103, [1.0, None], 1), (104, [], 0), (None, rows[1][1], rows[1][2]), (1, rows[1][1], rows[1][2])]
    ok = [r[2] is not None and r[1] is not None and len(r[1]) == 16 and all(v is not None and np.isfinite(v) for v in r[1]) and any(r[1]) for r in rows]
    cos = lambda a, b: float(np.dot(a, b) / (np.linalg.norm(a) * np.linalg.norm(b)))
    pairs = [(i, j) for i in range(len(rows)) for j in range(i) if ok[i] and ok[j] and rows[i][2] == rows[j][2] and cos(np.array(rows[i][1], float), np.array(rows[j][1], float)) >= 0.98]
    assert pairs
    degree = Counter(k for p in pairs for k in p)
    comp = components_of(len(rows), pairs)
    least = {c: min((rows[i][0] for i in range(len(rows)) if comp[i] == c and rows[i][0] is not None), default=None) for c in set(comp)}
    want = sorted(((r[0], degree[i], least[comp[i]], r[0] == least[comp[i]]) for i, r in enumerate(rows)), key=repr)
    docs = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int").selectExpr("*", "1 AS node", "'x' AS e", "2 AS a")
    assert sorted(map(tuple, embeddings.near_vectors(docs, 0.98, tile=8).collect()), key=repr) == want
    assert embeddings.near_vectors(docs.where("false"), 0.98).count() == 0


def test_op4_extreme_magnitudes(spark):
    rows = [(1, [1e200, 2e200], 1), (2, [1e-200, 2e-200], 1), (3, [1.0, 2.0], 1), (4, [2.0, -1.0], 1), (5, [5e-324, 0.0], 1), (6, [1.0, 0.0], 1)]
    docs = spark.createDataFrame(rows, "vec_id long, embedding array<double>, label int")
    got = sorted(map(tuple, embeddings.near_vectors(docs, 0.98).collect()))
    assert got == [(1, 2, 1, True), (2, 2, 1, False), (3, 2, 1, False), (4, 0, 4, True), (5, 1, 5, True), (6, 1, 5, False)]


def test_op4_bounds_are_rigorous():
    rng = np.random.default_rng(6)
    u = rng.normal(size=(200, 24))
    u /= np.linalg.norm(u, axis=1)[:, None]
    q, s, r, e = embeddings.quantise(u)
    approx = (s[:, None] * q) @ (s[:, None] * q).T
    assert (np.abs(u @ u.T - approx) <= r[:, None] * e + e[:, None] * (r + e) + 1e-12).all()


def test_op9_brute_force(spark):
    docs = prose(5, 70) + [(500, " ".join(["same"] * 120)), (501, "y " * 55 + "z " * 55), (None, prose(5, 70)[3][1])]
    n, seen = 20, Counter()
    words = [(i, (t or "").encode().split()) for i, t in docs]
    for _, ws in words:
        seen.update(tuple(ws[s : s + n]) for s in range(len(ws) - n + 1))
    want = []
    for i, ws in words:
        spans = []
        for s in range(len(ws) - n + 1):
            if seen[tuple(ws[s : s + n])] > 1:
                if spans and s <= spans[-1][1]:
                    spans[-1][1] = s + n
                else:
                    spans.append([s, s + n])
        want += [(i, a, b) for a, b in spans]
    got = [tuple(r) for r in suffix_dedup.repeated_passages(frame(spark, docs), n, 9).collect()]
    assert sorted(got, key=repr) == sorted(want, key=repr)
    assert suffix_dedup.repeated_passages(spark.createDataFrame([], SCHEMA)).count() == 0


def test_op10_equals_sql_and_odd_rows(spark):
    docs = prose(7, 40)
    items = [(0, " ".join(docs[3][1].split()[:40])), (1, docs[5][1][:60]), (2, "short item"), (3, None), (4, "..."), (5, "The OF and"), (None, docs[8][1])]
    docs = docs + [(900, "a Short-Item here, the of and!"), (901, docs[8][1].upper())]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = sorted(map(tuple, decontaminate.contamination(frame(spark, docs), bench).drop("row").collect()), key=repr)
    c = duckdb.connect()
    c.sql("CREATE TABLE documents(doc_id BIGINT, text VARCHAR)")
    c.sql("CREATE TABLE benchmark(item_id BIGINT, text VARCHAR)")
    c.executemany("INSERT INTO documents VALUES (?, ?)", docs)
    c.executemany("INSERT INTO benchmark VALUES (?, ?)", items)
    want = c.sql(decontaminate.OP10_SQL).fetchall()
    assert len(got) == len(docs)
    assert {(g[0], g[1], g[2], g[5]) for g in got} == {(w[0], w[1], w[2], w[5]) for w in want}
    assert any(g[3] for g in got) and any(g[5] for g in got)
    assert decontaminate.contamination(frame(spark, docs), bench.where("false")).where("n_hit > 0").isEmpty()


def test_pipeline_stages(spark, sf):
    import corpus_pipeline as p

    docs = spark.read.parquet(f"{sf}/documents.parquet")
    assert [n for n, _ in p.STAGES] == ["toxicity", "line dedup", "near copies", "decontamination", "encoding"]
    from hotcell.llm.common import written

    for name, stage in p.STAGES:
        out, _ = written(stage(spark, docs, sf), "test")
        if name != "encoding":
            assert out.columns == docs.columns
        if name in ("toxicity", "near copies", "decontamination"):
            assert out.exceptAll(docs).isEmpty()
        if name == "near copies":
            assert simhash.near_duplicates(docs, 5, 3).select("component_id").distinct().count() == out.count()
        if name == "decontamination":
            bad = decontaminate.contamination(docs, spark.read.parquet(f"{sf}/benchmark.parquet")).where("contaminated").select("doc_id")
            assert out.count() == docs.join(bad, "doc_id", "left_anti").count()
        docs = out
    assert docs.count() > 0 and {"doc_id", "n_tokens", "ids_sha256", "decoded_sha256", "ids"} <= set(docs.columns)


def test_pipeline_near_copies_of_null_and_repeated_ids(spark):
    import corpus_pipeline as p

    text = lambda seed: " ".join(random.Random(seed).choices(["w%d" % k for k in range(400)], k=60))
    # unlike texts without ids all stay, and so do the two unlike texts of one id; exact copies go down to one
    docs = [(None, text(1)), (None, text(2)), (None, text(3)), (None, text(3)), (7, text(4)), (7, text(5)), (8, text(5)), (None, text(4))]
    got = p.drop_near_copies(spark, frame(spark, docs).coalesce(1), "").collect()
    want = [(None, text(1)), (None, text(2)), (None, text(3)), (7, text(4)), (7, text(5))]
    assert sorted(((r.doc_id, r.text) for r in got), key=repr) == sorted(want, key=repr)


def shingled(t, size=5):
    ws = (t or "").lower().split()
    return frozenset(" ".join(ws[k : k + size]) for k in range(max(1, len(ws) - size + 1))) if ws else frozenset()


def test_pipeline_near_copies_equal_brute_force_jaccard(spark):
    import corpus_pipeline as p

    rng = random.Random(21)
    word = lambda: "w%d" % rng.randrange(4000)
    docs = [(i, t) for i, t in prose(9, 30)]
    for k in range(50):
        ws = [word() for _ in range(rng.choice((60, 150, 400)))]
        docs.append((1000 + 3 * k, " ".join(ws)))
        for n in (1, 2):  # changed words in so many places that the similarity lies on both sides of 0.8
            near = list(ws)
            for at in rng.sample(range(len(ws)), max(1, round(len(ws) * rng.choice((0.005, 0.012, 0.018, 0.022, 0.03, 0.06))))):
                near[at] = word()
            docs.append((1000 + 3 * k + n, " ".join(near)))
    sets = [shingled(t) for _, t in docs]
    alike = lambda a, b: a == b or 5 * len(a & b) >= 4 * len(a | b)
    pairs = [(i, j) for i in range(len(docs)) for j in range(i) if alike(sets[i], sets[j])]
    apart = [(simhash.fingerprint((docs[i][1] or "").encode(), 5) ^ simhash.fingerprint((docs[j][1] or "").encode(), 5)).bit_count() for i, j in pairs]
    assert sum(d > 3 for d in apart) > 20  # those that three bits lost
    comp = components_of(len(docs), pairs)
    want = sorted(docs[i][0] for i in range(len(docs)) if comp[i] == i)
    assert sorted(r.doc_id for r in p.drop_near_copies(spark, frame(spark, docs), "").collect()) == want


def test_near_copies_recall_of_the_radius():
    """Pairs of shingle sets at a similarity of 0.8: nearly all are candidates."""
    rng = np.random.default_rng(3)
    met = three = 0
    for k in range(600):
        n = (90, 360, 1800)[k % 3]
        h = rng.integers(0, 1 << 64, n + n // 9, dtype=np.uint64)
        bits = []
        for part in (h[:n], h[n // 9 :]):  # 8 of 10 in common
            mixed = [part]
            for f in near_copies.MIX:
                x = (part ^ (part >> np.uint64(29))) * np.uint64(f)
                x = (x ^ (x >> np.uint64(32))) * np.uint64(near_copies.MIX[0])
                mixed.append(x ^ (x >> np.uint64(31)))
            bits.append([near_copies._majority(x) for x in mixed])
        apart = [(a ^ b).bit_count() for a, b in zip(*bits, strict=True)]
        met += apart[0] <= near_copies.RADIUS and sum(apart) <= near_copies.FAR
        three += apart[0] <= 3
    print("recall", met / 600, "at three bits", three / 600)
    assert met >= 0.985 * 600
    assert three <= 0.1 * 600


def test_near_copies_tiles(spark):
    """Small tiles give the components of one tile, with and without the forest."""
    docs = frame(spark, [(i, t) for i, t in prose(4, 40)])
    prints = near_copies.sketches(docs, 5, "doc_id").drop("doc_id").distinct().cache()
    rows = prints.collect()
    bits = lambda r: [r.fp, *(r[s] for s in near_copies.SKETCH)]
    far = lambda a, b: [((x ^ y) & (1 << 64) - 1).bit_count() for x, y in zip(bits(a), bits(b), strict=True)]
    ok = lambda a, b: (d := far(a, b))[0] <= 20 and sum(d) <= 120 and 5 * min(a.n, b.n) >= 4 * max(a.n, b.n)
    want = {frozenset((a.c, b.c)) for k, a in enumerate(rows) for b in rows[:k] if ok(a, b)}
    got = [frozenset((r.v, r.m)) for r in near_copies.candidates(prints, 20, 120, False, tile=4).collect()]
    assert len(got) == len(set(got)) and set(got) == want
    part = {frozenset((r.v, r.m)) for r in near_copies.candidates(prints, 20, 120, True, tile=4).collect()}
    assert part <= want
    at = {r.c: k for k, r in enumerate(rows)}
    comp = lambda pairs: components_of(len(rows), [tuple(at[c] for c in p) for p in pairs])
    assert comp(part) == comp(want)


ODD_DOCS = [(1, None), (2, ""), (None, "no id here"), (3, "tie tie tie"), (3, "tie tie tie"), (4, "word " * 30_000), (5, "\n\n")]


def odd_tables(spark):
    docs = frame(spark, ODD_DOCS).selectExpr("*", "7 AS row", "'own' AS __row", "1 AS component", "2 AS page")
    return [docs, docs.where("false"), docs.where("text IS NULL")]


@pytest.fixture(scope="module")
def labels_dir(spark, sf, tmp_path_factory):
    """A folder with the tables that the stages read beside the documents."""
    path = tmp_path_factory.mktemp("tables")
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{sf}/{t}.parquet").write.parquet(f"{path}/{t}.parquet")
    return str(path)


def test_pipeline_stages_on_odd_tables(spark, labels_dir):
    import corpus_pipeline as p

    for docs in odd_tables(spark):
        for name, stage in p.STAGES:
            out = stage(spark, docs, labels_dir)
            rows = out.count()
            if name != "encoding":
                assert out.columns == docs.columns
            if name in ("toxicity", "line dedup", "decontamination", "encoding"):
                assert rows == docs.count(), name
        near = p.drop_near_copies(spark, docs, labels_dir)
        assert near.count() == len({t or "" for _, t in ODD_DOCS if t is None or t.strip() or t == ""} - {None}) if docs.count() == len(ODD_DOCS) else near.count() <= 1


def test_pipeline_rows_do_not_depend_on_the_splits(spark, sf, tmp_path):
    """The same documents stay whether a table is read as one split a file or as many."""
    import corpus_pipeline as p

    rng = random.Random(8)
    line = lambda n: " ".join("w%d" % rng.randrange(3000) for _ in range(n))
    docs = [(i if i % 3 else None, line(60)) for i in range(120)]
    docs += [(1000 + i, t + " more") for i, (_, t) in enumerate(docs[:40])]
    frame(spark, docs).repartition(12).write.parquet(f"{tmp_path}/documents.parquet")
    spark.createDataFrame([(0, docs[7][1]), (1, docs[50][1])], "item_id long, text string").write.parquet(f"{tmp_path}/benchmark.parquet")
    size, seen = spark.conf.get("spark.sql.files.maxPartitionBytes"), []
    for limit in ("100m", "2k"):
        spark.conf.set("spark.sql.files.maxPartitionBytes", limit)
        spark.conf.set("spark.sql.files.openCostInBytes", "1k")
        try:
            table = spark.read.parquet(f"{tmp_path}/documents.parquet")
            kept = p.drop_contaminated(spark, p.drop_near_copies(spark, table, str(tmp_path)), str(tmp_path))
            seen.append(sorted(r.text for r in kept.collect()))
        finally:
            spark.conf.set("spark.sql.files.maxPartitionBytes", size)
            spark.conf.unset("spark.sql.files.openCostInBytes")
    assert seen[0] == seen[1] and len(seen[0]) == 118


@pytest.mark.parametrize("name", ["op1_byte_bpe", "op2_line_dedup", "op3_hilbert_shards", "op4_embedding_dedup", "op5_simhash", "op6_pii", "op7_toxicity", "op8_token_counts", "op9_repeated_passages", "op10_decontamination"])
def test_registered_queries_give_their_columns(spark, sf, name):
    from hotcell.llm.queries import QUERIES

    columns = {
        "op1_byte_bpe": "doc_id bigint, n_tokens bigint, ids_sha256 string, decoded_sha256 string",
        "op3_hilbert_shards": "doc_id bigint, size bigint, text_crc32 bigint, law string, shard int, slot bigint, grown_shard int",
        "op4_embedding_dedup": "vec_id bigint, n_links bigint, component_id bigint, kept boolean",
        "op5_simhash": "doc_id bigint, fingerprint string, component_id bigint",
        "op6_pii": "doc_id bigint, n_email bigint, n_ip bigint, n_card bigint, n_phone bigint, base_sha256 string, spans string",
        "op7_toxicity": "doc_id bigint, held_out boolean, score double, predicted int",
        "op8_token_counts": "doc_id bigint, n_bytes bigint, n_tokens bigint, over_limit boolean",
        "op10_decontamination": "doc_id bigint, n_words bigint, n_hit bigint, n_items bigint, items_sha256 string, contaminated boolean",
    }
    out = QUERIES[name](spark, sf)
    types = dict(out.dtypes)
    for column in filter(None, columns.get(name, "").split(", ")):
        key, kind = column.split(" ")
        assert types[key] == kind
    rows = out.collect()
    source = "embeddings" if name == "op4_embedding_dedup" else "documents"
    if name not in ("op9_repeated_passages",):
        assert len(rows) == spark.read.parquet(f"{sf}/{source}.parquet").count()
    if name == "op5_simhash":
        assert all(re.fullmatch("[0-9a-f]{16}", r.fingerprint) for r in rows)
    if name == "op7_toxicity":
        import zlib

        assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 3 == 1) and 0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in rows)
    if name == "op3_hilbert_shards":
        assert {r.law for r in rows} == {"rows"} and all(r.grown_shard is None for r in rows)
    if name == "op4_embedding_dedup":
        assert all(r.kept == (r.vec_id == r.component_id) for r in rows)


def test_candidates_meet_only_sets_of_like_sizes(spark):
    """Sets of unlike sizes share no tile pair, those at the border of 0.8 do, whatever their fingerprints."""
    from pyspark.sql import functions as F

    rows = [(k, n, 5, *([7] * len(near_copies.SKETCH))) for k, n in enumerate([0, 1, 2, 4, 5, 6, 8, 10, 64, 80, 81, 100, 125, 1000, 100_000])]
    classes = spark.createDataFrame(rows, "c long, n int, fp long, " + ", ".join(f"{s} long" for s in near_copies.SKETCH))
    found = near_copies.candidates(classes, near_copies.RADIUS, near_copies.FAR, False)
    want = {frozenset((a[0], b[0])) for a in rows for b in rows if a[0] < b[0] and 5 * min(a[1], b[1]) >= 4 * max(a[1], b[1])}
    got = [frozenset((r.v, r.m)) for r in found.collect()]
    assert len(got) == len(set(got)) and set(got) == want
    plan = near_copies.candidates(classes.where(F.col("n").isin(1, 100_000)), near_copies.RADIUS, near_copies.FAR, False)._jdf.queryExecution().optimizedPlan().toString()
    assert "bit_count" not in plan
