"""Operators on texts against the libraries and against brute force."""

import hashlib
import os
import random
import re
import string
import uuid
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from querydelta.llm import bpe_codec, ngram_join as nj, packing, secret_scan, textscan as ts, token_counts as tc, vocabulary

P = pytest.importorskip("querydelta._tokenizer_assets")
BITS = ["ab", "eé", "é  b", "\xa0 b", "\xa0  b", " \x0b  c", "'s", "'S", "don't", "!'s", "<|endoftext|>", "<|ENDOFTEXT|>", "<<|endoftext|>>", "≠", "ΑΣ b", "12a", "a1!", "  ", "\n\n x", "\t", "漢字", "😀!", "²3", "\x1c  z", "...", "a.b,c", "The the", "hello world", "▁"]
DOCS = "doc_id long, text string, lang string"


def texts(n, seed=3):
    r = random.Random(seed)
    return ["".join(r.choice(BITS) + r.choice(["", " "]) for _ in range(r.randint(0, 14))) for _ in range(n)]


def docs(spark, rows):
    return spark.createDataFrame([(i, t, "x") for i, t in rows], DOCS)


def sample(n=200):
    return [*enumerate(texts(n)), (1000, None), (1001, ""), (1002, "long words " * 30_000), (1003, texts(1)[0]), (0, texts(1)[0])]


def test_hashes_tell_words_apart():
    words = sorted({w for t in texts(500) for w in t.split()})
    raw, at = ts.buffers(pa.array(words))
    assert len(set(ts.hashes(raw, at[:-1], at[1:]).tolist())) == len(words)


@pytest.mark.parametrize("name,fold", [("word_bpe_49k.json", True), ("byte_bpe_50k.json", False)])
def test_parts_encode_as_the_whole(name, fold):
    e = vocabulary.PartEncoder(P.path(name), fold)
    t = texts(2000)
    want = e.encode(t)
    raw, at = ts.buffers(pa.array(t))
    s, en, h = e.split(raw, at)
    index = e.lookup(raw, s, en, h)
    flat, n = ts.ragged(e.at, e.length, index)
    run = np.append(0, np.cumsum(n))[np.searchsorted(s, at)]
    assert [e.ids[flat][a:b].tolist() for a, b in zip(run[:-1], run[1:])] == want


def test_prefix_counts_equal_encoding_each_prefix():
    c = tc.PrefixCounter(tc.default_model())
    t = texts(150) + [" " * k + "hello" for k in range(30)]
    got, within = [], []
    for _, _, w, counts in c.scan(pa.array(t), 10, True):
        got += counts
        within += w.tolist()
    for text, counts, w in zip(t, got, within):
        want = [len(c.model.encode(text[: i + 1])) for i in range(len(text))]
        assert counts == want
        assert w == max([i + 1 for i, n in enumerate(want) if n <= 10], default=0)


def test_token_counts_rows(spark):
    rows = sample()
    model = tc.PrefixCounter(tc.default_model()).model
    got = {r.doc_id: r for r in tc.token_counts(docs(spark, rows), limit=50).collect()}
    for i, t in rows[:-1]:
        if i:
            n = len(model.encode(t or ""))
            assert (got[i].n_tokens, got[i].n_bytes, got[i].over_limit) == (n, len((t or "").encode()), n > 50)
    assert tc.token_counts(docs(spark, [])).count() == 0


def test_codec_round_trip(spark):
    from tokenizers import Tokenizer

    k = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    rows = sample()
    out = bpe_codec.encode_documents(docs(spark, rows), block=4000)
    got = {r.doc_id: r for r in out.collect()}
    for i, t in rows[:-1]:
        if i:
            ids = k.encode(t or "", add_special_tokens=False).ids
            assert list(got[i].ids) == ids and got[i].decoded == k.decode(ids, skip_special_tokens=False) == (t or "")
    some = out.where("doc_id in (3, 5, 1000)")
    assert {r.doc_id: bytes(r.decoded or b"").decode() for r in bpe_codec.decode_ids(some).collect()} == {i: t or "" for i, t in rows if i in (3, 5, 1000)}
    assert bpe_codec.encode_documents(docs(spark, [])).count() == 0


def test_codec_uses_the_answers_of_the_word_table(spark, tmp_path, monkeypatch):
    """Blocks encode no word themselves: all answers come back to the blocks that asked."""
    rows = [(i, t) for i, t in enumerate(texts(400))]
    path = str(tmp_path / "d")
    docs(spark, rows).repartition(5).write.parquet(path)
    asked = str(tmp_path / "asked")
    os.makedirs(asked)
    real = bpe_codec.note_unanswered
    monkeypatch.setattr(bpe_codec, "note_unanswered", lambda n: open(f"{asked}/{uuid.uuid4().hex}", "w").write(str(n)))
    assert bpe_codec.encode_documents(spark.read.parquet(path), block=4000).count() == 400
    counts = [int(open(f"{asked}/{f}").read()) for f in os.listdir(asked)]
    assert counts and not any(counts) and real(3) is None


def test_packing_keeps_every_id_once(spark):
    from tokenizers import Tokenizer

    k = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    rows = [(i, t) for i, t in sample() if i or t is None][:-1]
    got = packing.pack(docs(spark, rows), capacity=64, group=50).collect()
    by, seqs = {}, {}
    for r in got:
        by.setdefault(r.doc_id, []).append(r)
        seqs.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for i, t in rows:
        ids, at = [*k.encode(t or "", add_special_tokens=False).ids, 2], 0
        for r in sorted(by[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(np.array(ids[at : at + r.length], "<u4").tobytes())
            at += r.length
        assert at == len(ids)
    for parts in seqs.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 64
    assert packing.pack(docs(spark, [])).count() == 0


def test_first_fit_decreasing_equals_plain():
    r = np.random.default_rng(1)
    sizes = r.integers(1, 65, 300)
    bins, offsets = packing.first_fit_decreasing(sizes, 64)
    room: list[int] = []
    for i in np.argsort(-sizes, kind="stable"):
        b = next((k for k, x in enumerate(room) if x >= sizes[i]), len(room))
        if b == len(room):
            room.append(64)
        assert (bins[i], offsets[i]) == (b, 64 - room[b])
        room[b] -= sizes[i]


LOWER = str.maketrans(string.ascii_uppercase, string.ascii_lowercase)


def shingles(t):
    words = re.findall("[^\x20\x09-\x0d]+", (t or "").translate(LOWER))
    return frozenset(tuple(words[i : i + 5]) for i in range(len(words) - 4)) if len(words) >= 5 else frozenset([tuple(words)] if words else [])


def brute_components(rows):
    """id -> (size of the set, smallest id reachable, number of links)."""
    sets = {i: shingles(t) for i, t in rows}
    up = {i: i for i in sets}
    links = dict.fromkeys(sets, 0)

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    ids = sorted(sets)
    for a in ids:
        for b in ids:
            if a < b and sets[a] and 100 * len(sets[a] & sets[b]) >= 80 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
                links[a] += 1
                links[b] += 1
    return {i: (len(sets[i]), root(i), links[i]) for i in ids}


def joined(df, **options):
    return {r.doc_id: (r.n_shingles, r.component_id, r.n_links) for r in nj.ngram_join(df, **options).collect()}


def copies(n, seed=5):
    r = random.Random(seed)
    base = [[r.choice("abcdefghij") * r.randint(1, 3) for _ in range(r.choice([1, 3, 5, 6, 8, 9, 12, 20, 40, 100, 300]))] for _ in range(25)]
    rows = []
    for i in range(n):
        words = list(r.choice(base))
        for _ in range(r.randint(0, max(1, len(words) // 30))):
            words.insert(r.randint(0, len(words)), r.choice("xyz") * r.randint(1, 9))
        rows.append((3 * i + 1, r.choice([" ", "\n"]).join(words)))
    return rows


def test_ngram_join_equals_brute_force(spark):
    rows = [*copies(500), (9000, None), (9001, ""), (9002, " \n "), (9003, "A b C d e"), (9004, "a B c d E")]
    assert joined(docs(spark, rows)) == brute_components(rows)


@pytest.mark.parametrize("sizes", [(1024, 1024), (60, 40)])
def test_links_of_crowded_groups_are_counted(spark, monkeypatch, sizes):
    """A group of unequal near copies: components and the number of links are whole, in blocks too."""
    monkeypatch.setattr(nj, "BLOCK_SETS", sizes[0])
    monkeypatch.setattr(nj, "SPREAD", sizes[1])
    r = random.Random(6)
    base = ["".join(r.choice(string.ascii_lowercase) for _ in range(6)) for _ in range(200)]
    rows = []
    for i in range(220):
        words = list(base)
        for _ in range(r.randint(0, 6)):
            words[r.randrange(200)] = f"w{r.randrange(10**6)}"
        rows.append((i + 1, " ".join(words)))
    rows += [(1000 + i, rows[i % 7][1]) for i in range(30)] + [(5000 + i, t) for i, t in copies(60)]
    want = brute_components(rows)
    assert len({c for _, c, _ in want.values()}) > 3 and 0 < want[1][2] < 249
    assert joined(docs(spark, rows)) == want


def test_ngram_join_of_repeated_and_missing_ids(spark):
    t = [" ".join(f"{c}{i}" for i in range(30)) for c in "abc"]
    df = spark.createDataFrame([(5, t[0], "x"), (5, t[1], "x"), (5, t[1], "x"), (None, t[1], "x"), (None, t[2], "y"), (None, t[2] + " z", "y"), (None, None, "y"), (4, t[0], "y"), (3, "", "z")], DOCS)
    got = sorted((r.doc_id or 0, r.n_shingles, r.component_id or 0, r.n_links) for r in nj.ngram_join(df).collect())
    assert got == sorted([(5, 26, 4, 1), (5, 26, 5, 2), (5, 26, 5, 2), (0, 26, 5, 2), (0, 26, 0, 1), (0, 27, 0, 1), (0, 0, 0, 0), (4, 26, 4, 1), (3, 0, 3, 0)])


def test_ngram_join_empty(spark):
    assert nj.ngram_join(docs(spark, [])).count() == 0


def test_pigeonhole_holds_for_every_size():
    bands = nj.Bands(80)
    for y in range(1, 3000, 7):
        for x in range(y, y * 5 // 4 + 1, 3):
            assert bands.budget(np.array(x), np.array(y)) <= bands.segments[bands.of(np.array(y))]


ASSIGN = re.compile(r"""([pP][aA][sS][sS][wW][oO][rR][dD]|[pP][aA][sS][sS][wW][dD]|[sS][eE][cC][rR][eE][tT]|[tT][oO][kK][eE][nN]|[aA][pP][iI]_?[kK][eE][yY])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""")


def base_spans(t):
    t, out = t or "", []
    out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(t) if len(m[2]) >= 12]
    for k, (p, n) in enumerate(((r"AKIA[A-Z0-9]+", 18), (r"[0-9a-f]+", 16)), 1):
        out += [(m.start(), k, m.end()) for m in re.finditer(p, t) if len(m[0]) >= n]
    return sorted(out)


def secret_rows():
    r = random.Random(3)
    bits = ["password", "Token", "API_KEY", "apikey", " = ", ": ", '"', "'", "=", "AKIA", "ABCDEFGH1234567", "deadbeef01", "0123456789abcdef", "é", "😀", " ", "\n", "abcd.EFGH/ij+kl", "secret", "-----BEGIN RSA PRIVATE KEY-----", "-----END RSA PRIVATE KEY-----"]
    return [(i, "".join(r.choice(bits) for _ in range(r.randint(0, 14)))) for i in range(600)] + [(700, None), (701, ""), (702, "token=abcdefghijklmnop " * 3000)]


def test_secrets_equal_plain_search(spark):
    rows = secret_rows()
    got = {r.doc_id: r for r in secret_scan.scan_digest(docs(spark, rows)).collect()}
    for i, t in rows:
        want = base_spans(t)
        text = ",".join(f"{secret_scan.BASE[k]}:{a}:{b}" for a, k, b in want)
        assert [got[i].n_assign, got[i].n_access, got[i].n_hex] == [sum(x[1] == k for x in want) for k in range(3)]
        assert got[i].base_sha256 == hashlib.sha256(text.encode()).hexdigest()


def test_secrets_of_one_text_in_their_thousands(spark):
    bit = 'token="abcdefghijkl" AKIAABCDEFGH1234567 0123456789abcdef0 é '
    t = bit * 1500
    (r,) = secret_scan.scan_digest(docs(spark, [(1, t)])).collect()
    want = base_spans(t)
    assert (r.n_assign, r.n_access, r.n_hex) == (1500, 1500, 1500)
    assert r.base_sha256 == hashlib.sha256(",".join(f"{secret_scan.BASE[k]}:{a}:{b}" for a, k, b in want).encode()).hexdigest()
    (r,) = secret_scan.redact(docs(spark, [(1, t)])).collect()
    assert r.text == "[SECRET] [SECRET] [SECRET] é " * 1500 or r.text == '[SECRET]" [SECRET] [SECRET] é ' * 1500


def test_ledger_scans_each_version_once(spark, tmp_path):
    ledger = str(tmp_path / "ledger")
    rows = [(1, "token=abcdefghijklmnop"), (2, "token=abcdefghijklmnop"), (3, "nothing")]
    first = {r.doc_id: len(r.spans) for r in secret_scan.scan(docs(spark, rows), ledger).collect()}
    assert first == {1: 1, 2: 1, 3: 0}
    again = {r.doc_id: len(r.spans) for r in secret_scan.scan(docs(spark, [*rows, (4, "AKIA" + "A" * 16)]), ledger).collect()}
    assert again == {**first, 4: 1}
    assert spark.read.parquet(ledger).count() == 3


def test_query_and_redaction_share_the_ledger(spark, tmp_path):
    ledger = str(tmp_path / "ledger")
    rows = [(1, "a token=abcdefghijklmnop b"), (2, "a token=abcdefghijklmnop b"), (3, "nothing"), (4, None)]
    held = lambda: spark.read.parquet(ledger).count()
    spark.conf.set("spark.querydelta.secrets.ledger", ledger)
    try:
        assert {r.doc_id: r.n_assign for r in secret_scan.scan_digest(docs(spark, rows)).collect()} == {1: 1, 2: 1, 3: 0, 4: 0}
        assert held() == 3
        clean = [(1, "a [SECRET] b"), (2, "a [SECRET] b"), (3, "nothing"), (4, None)]
        got = secret_scan.redact(docs(spark, rows))
        assert got.columns == docs(spark, rows).columns and sorted((r.doc_id, r.text) for r in got.collect()) == clean
        assert held() == 3  # nothing was scanned again
        more = secret_scan.redact(docs(spark, [*rows, (5, "AKIA" + "A" * 16)])).collect()
        assert sorted((r.doc_id, r.text) for r in more) == [*clean, (5, "[SECRET]")] and held() == 4
        # a version that two runs added, and one of other rules, change nothing
        spark.read.parquet(ledger).write.mode("append").parquet(str(tmp_path / "twice"))
        spark.read.parquet(str(tmp_path / "twice")).write.mode("append").parquet(ledger)
        spark.read.parquet(str(tmp_path / "twice")).withColumn("rules", F.lit("other")).withColumn("spans", F.slice("spans", 1, 0)).write.mode("append").parquet(ledger)
        assert sorted((r.doc_id, r.text) for r in secret_scan.redact(docs(spark, rows)).collect()) == clean
        assert secret_scan.scan_digest(docs(spark, rows)).count() == 4
    finally:
        spark.conf.unset("spark.querydelta.secrets.ledger")


def test_redaction_leaves_no_secret(spark):
    """What stays is the text around the union of all spans, and a second scan finds nothing in it."""
    pem = re.compile(r"(?s)-----BEGIN [A-Z ]*PRIVATE KEY-----.*?-----END [A-Z ]*PRIVATE KEY-----")
    rows = [*secret_rows(), (800, "x" + secret_rows()[5][1])]
    df = docs(spark, rows).withColumn("_blob", F.lit(1)).withColumn("_spans", F.lit("s"))
    clean = secret_scan.redact(df)
    assert clean.columns == df.columns
    for r, (i, t) in zip(clean.orderBy("doc_id").collect(), rows):
        spans = sorted([(a, b) for a, _, b in base_spans(t)] + [m.span() for m in pem.finditer(t or "")])
        want, at = "", 0
        for a, b in spans:
            if a >= at:
                want += (t or "")[at:a] + "[SECRET]"
            at = max(at, b)
        assert (r.doc_id, r._blob, r._spans) == (i, 1, "s") and r.text == (want + t[at:] if spans else t)
    found = secret_scan.scan(clean).where("size(spans) > 0").count()
    assert found == sum(bool(base_spans(r.text)) for r in clean.collect())


def test_text_operators_on_empty_tables_and_clashing_columns(spark):
    odd = docs(spark, [(1, "hello world"), (None, None)]).selectExpr("doc_id", "text", "lang as n_tokens", "lang as spans", "1 as n", "2 as k1", "3 as part")
    assert {(r.doc_id, r.n_tokens) for r in tc.token_counts(odd).collect()} == {(1, len(tc.PrefixCounter(tc.default_model()).model.encode("hello world"))), (None, 0)}
    assert {(r.doc_id, r.decoded) for r in bpe_codec.encode_documents(odd).collect()} == {(1, "hello world"), (None, "")}
    assert {(r.doc_id, r.component_id) for r in nj.ngram_join(odd).collect()} == {(1, 1), (None, None)}
    assert sorted(r.doc_tokens for r in packing.pack(odd).collect()) == [1, 3]
    assert {(r.doc_id, r.spans) for r in secret_scan.scan_digest(odd).collect()} == {(1, ""), (None, "")}
    none = odd.limit(0)
    assert secret_scan.scan_digest(none).count() == secret_scan.redact(none).count() == 0


def complements(n):
    """Two words of n letters built by repeated complementing: polynomials modulo 2**64 mix them up."""
    a, b = "a", "b"
    while len(a) < n:
        a, b = a + b, b + a
    return a, b


def alike():
    a, b = complements(1024)
    return [(1, f"{a} x {a}"), (2, f"{b} x {b}"), (3, a), (4, b), (5, a.upper()), (6, f"{a}{b} {b}{a}")]


@pytest.fixture(params=[False, True], ids=["hash", "few hashes"])
def few_hashes(request, monkeypatch):
    """With `few hashes` nearly every word shares its hash with others."""
    if request.param:
        real = ts.hashes
        monkeypatch.setattr(ts, "hashes", lambda raw, starts, ends: ts.mix(real(raw, starts, ends) % np.uint64(4000)) | np.uint64(1))


def test_store_tells_words_of_one_hash_apart(few_hashes):
    words = sorted({w for t in texts(300) for w in t.split()} | {w for _, t in alike() for w in t.split()} | {"x" * n for n in range(1, 40)} | {"x" * n + "y" + "x" * 20 for n in range(9)})
    raw, at = ts.buffers(pa.array(words * 3))
    store = ts.PartStore(4)
    got = store.rows(raw, at[:-1], at[1:], ts.hashes(raw, at[:-1], at[1:]))
    assert len(store) == len(words) and len(set(got[: len(words)].tolist())) == len(words)
    assert (got.reshape(3, -1) == got[: len(words)]).all()


@pytest.mark.parametrize("name,fold", [("word_bpe_49k.json", True), ("byte_bpe_50k.json", False)])
def test_encoders_with_shared_hashes(name, fold, few_hashes):
    e = vocabulary.PartEncoder(P.path(name), fold)
    t = [*texts(300), *(x for _, x in alike())]
    want = e.encode(t)
    raw, at = ts.buffers(pa.array(t))
    s, en, h = e.split(raw, at)
    index = e.lookup(raw, s, en, h)
    flat, n = ts.ragged(e.at, e.length, index)
    run = np.append(0, np.cumsum(n))[np.searchsorted(s, at)]
    assert [e.ids[flat][a:b].tolist() for a, b in zip(run[:-1], run[1:])] == want


def test_prefix_counts_with_shared_hashes(few_hashes):
    c = tc.PrefixCounter(tc.default_model())
    t = [*texts(40), *(x for _, x in alike())]
    got = [x for _, _, _, counts in c.scan(pa.array(t), 10, True) for x in counts]
    for text, counts in zip(t, got):
        assert counts[-1:] == [len(c.model.encode(text))][: len(counts)]


def test_long_parts_without_cuts_are_counted(monkeypatch):
    import time

    r = random.Random(2)
    c = tc.PrefixCounter(tc.default_model())
    t = ["".join(r.choice(string.ascii_letters + "é漢") for _ in range(n)) for n in (399, 401, 2000)] + [" " * 900, "ab" * 700]
    got = [x for _, _, _, counts in c.scan(pa.array(t), 10, True) for x in counts]
    for text, counts in zip(t, got):
        for i in (0, 1, 50, len(text) // 2, len(text) - 1):
            assert counts[i] == len(c.model.encode(text[: i + 1]))
    long, began = "".join(r.choice(string.ascii_lowercase) for _ in range(400_000)), time.time()
    tokens = sum(int(x.sum()) for _, x, _, _ in c.scan(pa.array([long]), 10, False))
    assert tokens == len(c.model.encode(long)) and time.time() - began < 60


def test_a_part_that_pairs_cannot_split_is_counted_by_the_library(monkeypatch):
    c = tc.PrefixCounter(tc.default_model())
    monkeypatch.setattr(c, "_apart", lambda before, token: np.zeros(len(token), bool))
    t = ["hello wide world", "a", "漢字 x", " ", "long" * 150]
    got = [x for _, _, _, counts in c.scan(pa.array(t), 10, True) for x in counts]
    assert got == [[len(c.model.encode(x[: i + 1])) for i in range(len(x))] for x in t]


def test_long_words_built_alike_stay_apart(spark):
    """The two words shared a polynomial hash; every operator on words tells them apart."""
    from tokenizers import Tokenizer

    df = docs(spark, alike())
    k = Tokenizer.from_file(P.path("byte_bpe_50k.json"))
    for r in bpe_codec.encode_documents(df).collect():
        assert list(r.ids) == k.encode(dict(alike())[r.doc_id], add_special_tokens=False).ids and r.decoded == dict(alike())[r.doc_id]
    k = Tokenizer.from_file(P.path("word_bpe_49k.json"))
    for r in packing.pack(df).collect():
        ids = [*k.encode(dict(alike())[r.doc_id], add_special_tokens=False).ids, 2]
        assert r.ids_crc32 == zlib.crc32(np.array(ids[r.start : r.start + r.length], "<u4").tobytes())
    model = tc.PrefixCounter(tc.default_model()).model
    assert {r.doc_id: r.n_tokens for r in tc.token_counts(df).collect()} == {i: len(model.encode(t)) for i, t in alike()}
    assert joined(df) == brute_components(alike())
