"""Vectors, archives, recordings, classifiers and the pipeline."""

import base64
import hashlib
import os
import random
import re
import tracemalloc
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest

from querydelta.llm import media, quality, textscan as ts, toxicity, vector_dedup, warc
from querydelta.llm.common import components

SF = "/root/testdata/sf0.01"
needs_data = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data")


def test_components_of_paths_and_stars(spark):
    edges = [(i, i + 1) for i in range(1, 60)] + [(100, i) for i in range(101, 140)] + [(200, 200)]
    got = {r.id: r.component for r in components(spark.createDataFrame(edges, "a long, b long")).collect()}
    assert got == {**{i: 1 for i in range(1, 61)}, **{i: 100 for i in range(100, 140)}}


def brute(ids, vectors, t=0.9):
    ok = [v is not None and len(v) and None not in v and np.isfinite(v).all() and np.any(v) for v in vectors]
    up = {i: i for i in ids}
    links = dict.fromkeys(ids, 0)

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            if ok[a] and ok[b] and len(vectors[a]) == len(vectors[b]):
                x, y = np.array(vectors[a], float), np.array(vectors[b], float)
                if x @ y / np.linalg.norm(x) / np.linalg.norm(y) >= t:
                    links[ids[a]] += 1
                    links[ids[b]] += 1
                    p, q = root(ids[a]), root(ids[b])
                    up[max(p, q)] = min(p, q)
    return {i: (links[i], root(i), root(i) == i) for i in ids}


def test_vectors_equal_brute_force(spark):
    r = np.random.default_rng(2)
    base = r.normal(size=(12, 8))
    rows = [(i, (base[i % 12] + 0.25 * r.normal(size=8)).tolist()) for i in range(300)]
    rows += [(400 + i, rows[0][1]) for i in range(40)]
    rows += [(500, None), (501, []), (502, [0.0] * 8), (503, [1.0, None, *[0.0] * 6]), (504, [float("nan")] * 8), (505, [float("inf")] * 8), (506, [1.0, 2.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {x.vec_id: (x.n_links, x.component_id, x.kept) for x in vector_dedup.near_duplicates(df, block=64, cells=5).collect()}
    assert got == brute([i for i, _ in rows], [v for _, v in rows])
    assert vector_dedup.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<double>")).count() == 0


def test_vectors_of_many_lengths(spark):
    rows = [(n, [1.0] * n) for n in range(1, 1200)] + [(5000 + n, [1.0] * (n - 1) + [1.01]) for n in (300, 1100)] + [(6000, [2.0] * 700)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = {x.vec_id: (x.n_links, x.component_id) for x in vector_dedup.near_duplicates(df).collect()}
    linked = {300: (1, 300), 5300: (1, 300), 1100: (1, 1100), 6100: (1, 1100), 700: (1, 700), 6000: (1, 700)}
    assert got == {i: linked.get(i, (0, i)) for i, _ in rows}


def test_cells_of_a_large_table_need_little_memory():
    """Some millions of vectors get 1,000 cells; several workers of an executor compare with these."""
    r = np.random.default_rng(4)
    x, c = (v / np.linalg.norm(v, axis=1)[:, None] for v in (r.normal(size=(10_000, 64)), r.normal(size=(1000, 64))))
    tracemalloc.start()
    try:
        home, meets = vector_dedup._reached(x, c, 0.436)
        assert tracemalloc.get_traced_memory()[1] < 100e6
    finally:
        tracemalloc.stop()
    assert (home == (x @ c.T).argmax(axis=1)).all() and meets[np.arange(len(x)), home].all()


def test_vectors_of_clusters_equal_brute_force(spark):
    """Cells that part the vectors, cut into small blocks; a vector without id links with nothing."""
    r = np.random.default_rng(6)
    base = 3 * r.normal(size=(6, 16))
    x = (base[r.integers(0, 6, 900)] + r.normal(size=(900, 16))).astype(np.float32)
    x[50:80] = 2 * x[:30]
    rows = [(i, v.tolist()) for i, v in enumerate(x)]
    schema = "vec_id long, embedding array<float>"
    df = spark.createDataFrame([*rows, (None, [9.0, *[0.0] * 14, -9.0])], schema)
    got = {q.vec_id: (q.n_links, q.component_id, q.kept) for q in vector_dedup.near_duplicates(df, block=50).collect()}
    assert got == {**brute([i for i, _ in rows], [v for _, v in rows]), None: (0, None, None)}


def test_links_at_the_threshold_in_double_precision():
    """Cosines that single precision can't tell from the threshold, of pairs in one block and in two."""
    t = np.arccos(0.9) + np.array([-1e-9, -1e-12, 1e-12, 1e-9])
    x = np.stack([np.cos(t), np.sin(t)], axis=1)
    one = np.array([[1.0, 0.0]])
    assert sum((p.tolist() for p, _ in vector_dedup._links(x, one, False, 0.9)), []) == [0, 1]
    both = np.concatenate([one, x])
    got = [pair for p, q in vector_dedup._links(both, both, True, 0.9) for pair in zip(p.tolist(), q.tolist())]
    assert sorted(got) == [(0, 1), (0, 2), *((a, b) for a in range(1, 5) for b in range(a + 1, 5))]


def archive_truth(rows):
    by = {}
    for i, _, h in rows:
        by.setdefault(h or "", []).append(i)
    out = set()
    for i, _, h in rows:
        body, keep = (h or "").encode(), max(by[h or ""])
        out.add((i, len(body), base64.b32encode(hashlib.sha1(body).digest()).decode(), "response" if i == keep else "revisit", None if i == keep else keep))
    return out


@pytest.mark.parametrize("split", ["1k", "128m"])
def test_archives_come_back(spark, split):
    r = random.Random(1)
    record = "WARC/1.1\r\nWARC-Type: response\r\nWARC-Record-ID: <urn:page:9>\r\nContent-Length: 5\r\n\r\nhello\r\n\r\n"
    bits = ["WARC/1.1\r\n", "\r\n\r\n", "é", "x" * 50, "WARC/1.1\r\nContent-Length: 10\r\n\r\n", "Content-Length: 7\r\n", "😀", record, "WARC/1.1\r\nContent-Length: 3\r\n\r\nabc\r\n\r\n", "\n", "\r"]
    rows = [(i, r.choice(["http://a/" + str(i), None, "http://é/\r\n x"]), r.choice([None, "", "a", "".join(r.choice(bits) for _ in range(r.randint(0, 9)))])) for i in range(300)]
    old = spark.conf.get("spark.sql.files.maxPartitionBytes")
    spark.conf.set("spark.sql.files.maxPartitionBytes", split)
    try:
        got = warc.round_trip(spark.createDataFrame(rows, "page_id long, url string, html string"))
        assert {tuple(x) for x in got.select("page_id", "payload_bytes", "payload_digest", "record_type", "refers_to").collect()} == archive_truth(rows)
    finally:
        spark.conf.set("spark.sql.files.maxPartitionBytes", old)


def test_archives_of_odd_tables(spark):
    """Empty tables, repeated rows, null ids and columns that clash with those of the operator."""
    schema = "page_id long, url string, html string, id string, body int, digest string, size int, value string, file string, start int"
    rest = ("i", 1, "d", 2, "v", "f", 3)
    rows = [(1, "u", "a", *rest), (1, "u", "a", *rest), (2, None, "a", *rest), (3, "u", None, *rest), (None, "u", "b", *rest)]
    got = warc.round_trip(spark.createDataFrame(rows, schema)).select("page_id", "payload_bytes", "record_type", "refers_to").collect()
    assert sorted(map(str, (tuple(r) for r in got))) == sorted(map(str, [(1, 1, "revisit", 2), (1, 1, "revisit", 2), (2, 1, "response", None), (3, 0, "response", None), (None, 1, "response", None)]))
    assert warc.round_trip(spark.createDataFrame([], schema)).count() == 0


def test_media_of_odd_tables(spark):
    none = media.fingerprints(spark.createDataFrame([], "id long, pcm binary"), "id", "pcm")
    assert media.align(none).count() == 0
    rows = [(1, bytearray(b"x")), (1, bytearray(b"x")), (None, None)]
    got = media.align(media.fingerprints(spark.createDataFrame(rows, "id long, pcm binary").selectExpr("id", "pcm", "1 as ints", "2 as rep"), "id", "pcm")).collect()
    assert sorted((str(q.id), q.n_ints, q.aligned_to, str(q.component_id)) for q in got) == [("1", 0, None, "1"), ("1", 0, None, "1"), ("None", 0, None, "None")]


def test_vectors_at_the_threshold_and_clashing_columns(spark):
    rows = [(1, [1.0, 0.0]), (2, [3.0, 4.0]), (3, [0.0, 5.0]), (3, [0.0, 5.0]), (None, [1.0, 0.0])]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<double>").selectExpr("vec_id", "embedding", "1 as rep", "2 as n", "3 as cell")
    got = sorted(map(str, (tuple(r) for r in vector_dedup.near_duplicates(df, threshold=0.6).collect())))
    # 0.6 and 0.8: both ends of vector 2 are linked, the first exactly at the threshold
    assert got == sorted(map(str, [(1, 2, 1, True), (2, 4, 1, False), (3, 2, 1, False), (3, 2, 1, False), (None, 2, 1, None)]))


def test_recordings_align(spark):
    r = np.random.default_rng(0)
    x, y = media.render(r.normal(size=120)), media.render(r.normal(size=120))
    rows = [(1, x.tobytes()), (2, x[media.HOP * 30 :].tobytes()), (3, None), (4, b""), (5, y.tobytes()), (6, x.tobytes())]
    prints = media.fingerprints(spark.createDataFrame([(i, bytearray(b) if b is not None else None) for i, b in rows], "id long, pcm binary"), "id", "pcm")
    got = {q.id: q for q in media.align(prints).collect()}
    assert (got[2].aligned_to, got[2].offset, got[2].bit_error, got[2].component_id) == (1, 30, 0.0, 1)
    assert got[6].component_id == 1 and got[5].component_id == 5 and got[3].n_ints == got[4].n_ints == 0
    v = r.normal(size=64)
    f = media.fingerprint(media.render(v))
    wrong = lambda g: np.mean([bin(int(a) ^ int(b)).count("1") for a, b in zip(f, g)]) / 32
    assert wrong(media.fingerprint(media.render(v + 0.05 * r.normal(size=64)))) < 0.15 < wrong(media.fingerprint(media.render(r.normal(size=64))))


def plain_links(prints, run=3):
    """(hub, rep) -> (votes, offset, bit_error) of all pairs that hold, by trying every pair of places."""
    out = {}
    for hub, x in prints.items():
        for rep, y in prints.items():
            votes = Counter(p - q for p, a in enumerate(x) for q, b in enumerate(y) if a == b) if hub < rep else {}
            if votes and max(votes.values()) >= run:
                offset = min(votes, key=lambda o: (-votes[o], o))
                both = [(x[q + offset], b) for q, b in enumerate(y) if 0 <= q + offset < len(x)]
                error = sum((int(a) ^ int(b)).bit_count() for a, b in both) / 32 / len(both)
                if len(both) >= media.LEAST_OVERLAP and error <= media.MOST_ERROR:
                    out[hub, rep] = votes[offset], offset, error
    return out


@pytest.mark.parametrize("block", [300_000, 300])
def test_alignment_loses_no_candidate(spark, block, monkeypatch):
    r = np.random.default_rng(4)
    ints = lambda n: r.integers(0, 1 << 32, n, dtype=np.uint32)
    jingle, base = ints(5), ints(40)
    # 1 shares its jingle, twice, with 2 and 3, which are one recording behind it
    prints = {1: np.concatenate([jingle, ints(30), jingle]), 2: np.concatenate([jingle, base]), 3: np.concatenate([jingle, base[:35]])}
    for k in range(10, 30):  # noisy copies: every bit is wrong with the same chance
        wrong = (r.random((40, 32)) < 0.05) @ (1 << np.arange(32, dtype=np.uint64))
        prints[k] = base ^ wrong.astype(np.uint32)
    prints[40], prints[41], prints[42] = np.full(50, 7, np.uint32), np.full(30, 7, np.uint32), ints(40)
    monkeypatch.setattr(media, "BLOCK", block, raising=False)
    df = spark.createDataFrame([(i, v.view(np.int32).tolist()) for i, v in prints.items()], "id long, ints array<int>")
    got = {q.id: q for q in media.align(df).collect()}
    links = plain_links(prints)
    assert (2, 3) in links and (1, 2) not in links and all((2, k) in links for k in range(10, 30))
    for i in prints:
        best = min(((-v, h, o, e) for (h, k), (v, o, e) in links.items() if k == i), default=None)
        assert (got[i].aligned_to, got[i].offset) == (best[1:3] if best else (None, None)), i
        assert best is None or abs(got[i].bit_error - best[3]) < 1e-12
    label = {q.id: q.component for q in components(spark.createDataFrame(list(links), "a long, b long")).collect()}
    assert {i: q.component_id for i, q in got.items()} == {i: label.get(i, i) for i in prints}
    assert got[3].aligned_to == 2 and got[41].component_id == 40 and got[42].component_id == 42
    # votes are counted in parts
    monkeypatch.setattr(media, "VOTES_AT_ONCE", block)
    side = media.Side(np.array(list(prints)).tobytes(), np.array([len(v) for v in prints.values()]).tobytes(), np.concatenate(list(prints.values())).tobytes())
    parts = [zip(*(c.tolist() for c in p)) for p in media.block_links(side, side, True, 3, 8, 0.25)]
    assert {(h, k): (v, o, round(e, 9)) for p in parts for h, k, v, o, e in p} == {k: (v, o, round(e, 9)) for k, (v, o, e) in links.items()}


def test_grammar_reads_patterns():
    m, (i, t, target, no, said, other) = toxicity.Composed(), range(6)
    assert m.read([other, i]) == {"insult"}
    assert m.read([target, other, i]) == m.read([i, other, target]) == {"insult", "target"}
    assert m.read([target, *[other] * 9, i]) == {"insult"}
    assert m.read([no, other, i]) == {"insult", "negation"}
    assert m.read([said, other, i]) == {"insult", "report"}
    assert m.read([t, target]) == {"threat", "target"}


def plain_sums(model, text):
    """Pattern sums of a text by reading all its clauses."""
    out = np.zeros(len(toxicity.PATTERNS))
    for clause in re.split(r"[.;:!?\n|]+", "".join(c.lower()[0] for c in text)):
        words = re.findall(r"[^\W\d_]+(?:'[^\W\d_]+)?", clause)
        weight = {w: model._word_weights(toxicity.stem_keys(np.frombuffer(w.encode(), np.uint8), np.array([0]), np.array([len(w.encode())])))[0] for w in words}
        marks = model.machine.read([toxicity.INSULT if weight[w] > 0 else toxicity._FIXED.get(w, toxicity.OTHER) for w in words])
        if "insult" in marks:
            end = next((m for m in ("report", "negation", "target") if m in marks), None)
            out[toxicity.PATTERNS.index(f"insult+{end}" if end else "insult")] += sum(weight[w] for w in words)
        if "threat" in marks and not marks & {"report", "negation"}:
            out[toxicity.PATTERNS.index("threat+target" if "target" in marks else "threat")] += 1
    return out


def test_words_beside_marks_are_read():
    stems = ["idiota", "dépravé", "über", "d'un", "scum"]
    keys = np.array([toxicity.stem_keys(*(np.frombuffer(w.encode(), np.uint8), np.array([0]), np.array([len(w.encode())])))[0][0] for w in stems])
    order = np.argsort(keys)
    model = toxicity.ToxicityModel(keys[order], np.array([1.0, 2.0, 3.0, 4.0, 5.0])[order], np.zeros(len(toxicity.PATTERNS) + 1))
    bare = ["idiota", "tú idiota", "dich töten", "tuer vous", "dépravé", "scum", "über"]
    marked = ["¡IDIOTA!", "tú «idiota»", "dich TÖTEN", "«tuer» vous", "„DÉPRAVÉ“", "'scum'", "—über…"]
    both = pa.array(bare), pa.array(marked)
    a, b = (model.clause_sums(*ts.buffers(x)) for x in both)
    assert (a == b).all() and (a.sum(axis=1) > 0).all()
    r = random.Random(5)
    bits = [*stems, "IDIOTA", "DÉPRAVÉ", "ÜBER", "töten", "TÖTEN", "kill", "you", "nicht", "said", "x", "'", "’", "a'scum'b'über", "¡", "¿", "«", "»", "“", "—", "\xa0", "…", " ", " ", ". ", "7", "_", "²", "漢", "😀", "İ"]
    texts = ["".join(r.choice(bits) for _ in range(r.randint(0, 12))) for _ in range(2000)]
    got = model.clause_sums(*ts.buffers(pa.array([*texts, None, ""])))
    for text, row in zip([*texts, "", ""], got):
        assert np.allclose(row, plain_sums(model, text)), text


@needs_data
def test_classifiers_on_labelled_rows(spark):
    sf = "/root/testdata/sf0.1"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.train(docs, labels)
    rows = toxicity.score(docs.select("doc_id", "text"), model).join(labels, "doc_id").where(toxicity.held_out()).toPandas()
    assert ((rows.toxicity >= 0.5) == (rows.toxic == 1)).mean() > 0.96
    kept = quality.classify(docs, labels).select("doc_id", "keep").join(labels, "doc_id").toPandas()
    assert kept.keep[kept.quality == 1].mean() > 0.98 and kept.keep[kept.quality == 0].mean() < 0.05


ODD = "doc_id long, text string, source string, lang string, keep double, _host string, _path int, Toxicity string"


def test_classifiers_stand_odd_rows(spark):
    rows = [(1, None, None, None, 0.5, "h", 1, "t"), (2, "", "s", "l", 0.25, None, None, None), (3, "a " * 50_000, "s", None, 0.5, "h", 2, "u"), (3, "a " * 50_000, "s", None, 0.5, "h", 2, "u"), (None, "b", "s", "l", None, "g", 3, "v")]
    docs = spark.createDataFrame(rows, ODD)
    labels = spark.createDataFrame([(1, 1, 0), (2, 0, 1), (None, 1, 1)], "doc_id long, quality int, toxic int")
    got = quality.classify(docs, labels)
    assert got.columns == ["doc_id", "text", "source", "lang", "keep_given", "_host", "_path", "Toxicity", *quality.RESULTS]
    given = got.select("doc_id", "text", "source", "lang", "keep_given", "_host", "_path", "Toxicity").collect()
    assert Counter(map(tuple, given)) == Counter(rows)
    twice = got.where("doc_id = 3").select("quality_score").collect()
    assert len(twice) == 2 and twice[0] == twice[1]
    got = toxicity.score(docs, toxicity.train(docs, labels))
    assert got.columns == [*docs.columns[:-1], "Toxicity_given", "toxicity"]
    assert Counter(tuple(r)[:-1] for r in got.collect()) == Counter(rows)
    none = docs.limit(0)
    assert quality.classify(none, labels.limit(0)).count() == 0 and toxicity.score(none, toxicity.train(none, labels.limit(0))).count() == 0


def plain_posteriors(rows):
    """Host, path -> posterior by the definition, over (host, path, score) rows."""
    by, hosts = {}, {}
    for h, p, x in rows:
        by.setdefault((h, p), []).append(x)
        hosts.setdefault(h, []).append(x)
    rate = sum(x for *_, x in rows) / len(rows)

    def strength(groups):
        n = len(rows)
        if len(groups) < 2:
            return 1000.0
        inside = sum(sum((x - sum(g) / len(g)) ** 2 for x in g) for g in groups) / max(1, n - len(groups))
        spread = sum(len(g) * (sum(g) / len(g) - rate) ** 2 for g in groups)
        between = max(1e-9, (spread - (len(groups) - 1) * inside) / max(1e-9, n - sum(len(g) ** 2 for g in groups) / n))
        return min(1000.0, max(2.0, rate * (1 - rate) / between - 1))

    m, k = strength(list(hosts.values())), strength(list(by.values()))
    top = {h: (sum(g) + m * rate) / (len(g) + m) for h, g in hosts.items()}
    return {(h, p): (sum(g) + k * top[h]) / (len(g) + k) for (h, p), g in by.items()}, rate


def test_site_posteriors_equal_plain_ones(spark):
    r = random.Random(8)
    rows = [(h, p, min(1.0, max(0.0, r.gauss(0.8 - 0.1 * (i % 5), 0.2)))) for i, h in enumerate(["a", "b", None, "c", "d"]) for p in ["x", None, "y"] for _ in range(r.choice([1, 3, 40]))]
    for some in (rows, rows[:1], [("a", "x", 0.5)] * 4):
        got, rate = quality.site_posteriors(spark.createDataFrame(some, "h string, p string, doc_score double"), quality.F.col("h"), quality.F.col("p"))
        want, mean = plain_posteriors(some)
        got = {(q["_host"], q["_path"]): q.posterior for q in got.collect()}
        assert abs(rate - mean) < 1e-9 and got.keys() == want.keys()
        assert all(abs(got[k] - want[k]) < 1e-9 for k in want)


@needs_data
def test_quality_verdict_equals_plain_formula(spark):
    docs, labels = spark.read.parquet("/root/testdata/sf0.001/documents.parquet"), spark.read.parquet("/root/testdata/sf0.001/labels.parquet")
    model = quality.train(docs, labels)
    rows = quality.classify(docs, labels, model=model).collect()
    score = model.score(quality.measures(*ts.buffers(pa.array([q.text for q in rows]))))
    sites, rate = plain_posteriors([(q.source, q.lang, x) for q, x in zip(rows, score.tolist())])
    for q, x in zip(rows, np.clip(score, 1e-9, 1 - 1e-9)):
        site = sites[q.source, q.lang]
        z = np.log(x / (1 - x)) + np.log(site / (1 - site)) - np.log(rate / (1 - rate))
        assert abs(q.quality_score - 1 / (1 + np.exp(-z))) < 1e-6 and q.keep == (q.quality_score >= 0.5)


@needs_data
def test_pipeline_equals_its_stages(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    docs = spark.read.parquet(f"{SF}/documents.parquet")
    for name, stage in pipeline.STAGES:
        before = docs
        docs = spark.createDataFrame(stage(spark, docs, SF).toPandas())
        if name != "packing":
            assert docs.columns == pipeline.COLUMNS and docs.join(before, "doc_id", "left_anti").isEmpty()
    whole = pipeline.run(spark, SF)
    key = ["doc_id", "start", "length", "ids_crc32"]
    assert sorted(map(tuple, whole.select(key).collect())) == sorted(map(tuple, docs.select(key).collect()))
