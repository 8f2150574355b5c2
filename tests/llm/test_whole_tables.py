"""Queries against their SQL, and the pipeline against a plain version, on the smallest tables."""

import os
import re
import zlib

import numpy as np
import pytest
from test_other_operators import plain_posteriors, plain_sums
from test_text_operators import base_spans, brute_components

import __spark_entry__ as entry
from querydelta.llm import quality, textscan as ts, toxicity
from querydelta.llm.oracles import ORACLES

SF = "/root/testdata/sf0.001"
pytestmark = pytest.mark.skipif(not os.path.isdir(SF), reason="no test data")


@pytest.mark.parametrize("name", list(ORACLES))
def test_query_equals_its_sql(spark, name):
    import duckdb
    from test_entry import rows

    con = duckdb.connect()
    for t in ("documents", "embeddings", "pages"):
        con.execute(f"create view {t} as select * from '{SF}/{t}.parquet'")
    got = entry.queries()[name](spark, SF).toPandas()
    assert rows(got) == rows(con.execute(entry.oracle_sql()[name]).fetchdf()) and len(got)


PEM = re.compile(r"(?s)-----BEGIN [A-Z ]*PRIVATE KEY-----.*?-----END [A-Z ]*PRIVATE KEY-----")


def plain_redaction(text):
    out, at = "", 0
    for a, b in sorted([(a, b) for a, _, b in base_spans(text)] + [m.span() for m in PEM.finditer(text or "")]):
        if a >= at:
            out += text[at:a] + "[SECRET]"
        at = max(at, b)
    return out + (text or "")[at:]


def test_pipeline_equals_a_plain_version(spark):
    from querydelta import _tokenizer_assets
    import pyarrow as pa
    from tokenizers import Tokenizer

    pipeline = pytest.importorskip("corpus_pipeline")
    docs, labels = spark.read.parquet(f"{SF}/documents.parquet"), spark.read.parquet(f"{SF}/labels.parquet")
    rows = [r.asDict() for r in docs.collect()]
    # quality: the document's own score and its site's posterior, on the scale of log odds
    model = quality.train(docs, labels)
    own = model.score(quality.measures(*ts.buffers(pa.array([r["text"] for r in rows]))))
    sites, rate = plain_posteriors([(r["source"], r["lang"], x) for r, x in zip(rows, own.tolist())])
    logit = lambda p: np.log(p / (1 - p))
    rows = [r for r, x in zip(rows, np.clip(own, 1e-9, 1 - 1e-9)) if logit(x) + logit(sites[r["source"], r["lang"]]) - logit(rate) >= 0]
    # toxicity: all clauses read one by one
    model = toxicity.train(docs.where(docs.doc_id.isin([r["doc_id"] for r in rows])), labels)
    z = lambda t: np.log1p(plain_sums(model, t or "")) @ model.weights[:-1] + model.weights[-1]
    rows = [r for r in rows if z(r["text"]) < 0]
    # near duplicates: all pairs
    groups = brute_components([(r["doc_id"], r["text"]) for r in rows])
    rows = [r for r in rows if groups[r["doc_id"]][1] == r["doc_id"]]
    assert 20 < len(rows) < docs.count()
    # secrets and packing
    k, want = Tokenizer.from_file(_tokenizer_assets.path("word_bpe_49k.json")), set()
    for r in rows:
        ids = [*k.encode(plain_redaction(r["text"]), add_special_tokens=False).ids, 2]
        for a in range(0, len(ids), 4096):
            part = ids[a : a + 4096]
            want.add((r["doc_id"], a, len(part), zlib.crc32(np.array(part, "<u4").tobytes()), len(ids)))
    got = pipeline.run(spark, SF).collect()
    assert {(g.doc_id, g.start, g.length, g.ids_crc32, g.doc_tokens) for g in got} == want and len(got) == len(want)
    by = {}
    for g in got:
        by.setdefault(g.sequence_id, []).append((g.offset, g.length))
    for parts in by.values():
        at = 0
        for offset, n in sorted(parts):
            assert offset == at
            at += n
        assert at <= 4096


def test_stages_on_odd_tables(spark):
    pipeline = pytest.importorskip("corpus_pipeline")
    words = " ".join(f"Word{i} and then more of it, as plain people write." for i in range(30))
    rows = [(1, words, "en", "s", 5), (1, words, "en", "s", 5), (2, words, None, None, None), (None, words + " end", "en", "s", 5), (3, None, None, None, None), (4, "", "en", "s", 0)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string, n_chars long").selectExpr("*", "1 as keep", "2 as toxicity", "3 as _spans", "4 as component_id")
    for some in (docs, docs.limit(0)):
        for name, stage in pipeline.STAGES:
            out = stage(spark, some, SF)
            got = out.collect()
            assert out.columns == pipeline.COLUMNS or name == "packing"
            if name == "n-gram Jaccard join" and some is docs:
                # 1 stands for its copy 2; what has no id stays
                assert sorted(str(r.doc_id) for r in got) == ["1", "1", "3", "4", "None"]
            elif name in ("secret scans", "packing"):
                assert len(got) == some.count()
            else:
                assert len(got) <= some.count()
