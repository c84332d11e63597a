import re

import numpy as np
from pyspark.sql import functions as F
from tokenizers import Tokenizer

import corpus_pipeline
from cellgraph.llm import bpe, toxicity
from cellgraph.llm import decontaminate as dc
from tests.llm.test_decontaminate import score, words
from tests.llm.test_ngram_join import brute, grams
from tests.llm.test_spans import brute_pii

ADDED = re.compile(r"\[(LOCALPHONE|SSN|SPELLED|NAME)\]")


def test_stages_agree_with_brute_force(spark, tmp_path):
    given = "/root/testdata/sf0.001"
    docs = spark.read.parquet(f"{given}/documents.parquet")
    odd = spark.createDataFrame([(9001, None, None, None, None), (9002, "", "en", "s", 0), (9003, "", "en", "s", 0), (9004, "me@you.org", "en", "s", 10)], docs.schema)
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{given}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    docs.unionByName(odd).write.parquet(f"{tmp_path}/documents.parquet")
    docs = spark.read.parquet(f"{tmp_path}/documents.parquet")
    out = {r.doc_id: r for r in corpus_pipeline.run(spark, str(tmp_path)).collect()}

    rows = {r.doc_id: r.text for r in docs.collect()}
    model = toxicity.fit_toxicity(docs, spark.read.parquet(f"{tmp_path}/labels.parquet"))
    if model is not None:
        pair = toxicity.compressors(model)
        rows = {d: t for d, t in rows.items() if toxicity.score_text(t, model, pair) < 0.5}
    keep = {c for _, c, _ in brute(list(rows.items()))}
    rows = {d: t for d, t in rows.items() if not grams(t) or d in keep}
    items = [words(r.text) for r in spark.read.parquet(f"{given}/benchmark.parquet").collect()]
    rows = {d: t for d, t in rows.items() if not any(score(w, words(t)) >= min(dc.ENOUGH, dc.LEAST_SHARE * len(w)) for w in items)}
    assert set(out) == set(rows) and 9001 in out and 9002 in out and 9003 in out

    library = Tokenizer.from_file(bpe.default_path())
    for d, r in out.items():
        if rows[d] is not None and not ADDED.search(r.text):
            text, at, want = rows[d], 0, ""
            for a, _, b, kind in sorted(brute_pii(text), key=lambda s: (s[0], -s[2])):
                if a >= at:
                    want, at = want + text[at:a] + f"[{kind.upper()}]", b
            assert r.text == want + text[at:] and r.n_chars == len(r.text)
        ids = library.encode(r.text or "", add_special_tokens=False).ids
        assert list(np.frombuffer(r.ids, "<u4")) == ids and r.n_tokens == len(ids)
    assert set(docs.columns) | {"n_tokens", "ids"} == set(next(iter(out.values())).asDict())


def test_empty_documents(spark, tmp_path):
    given = "/root/testdata/sf0.001"
    for t in ("labels", "benchmark"):
        spark.read.parquet(f"{given}/{t}.parquet").write.parquet(f"{tmp_path}/{t}.parquet")
    spark.read.parquet(f"{given}/documents.parquet").where(F.lit(False)).write.parquet(f"{tmp_path}/documents.parquet")
    assert corpus_pipeline.run(spark, str(tmp_path)).count() == 0
