"""Columns whose names operators use inside, empty tables, repeated rows and very long texts."""

import time

from pyspark.sql import functions as F

import corpus_pipeline
from cellgraph.llm import archive, cover_tree, decontaminate, language, ngram_join, personal_data, secrets, sharding, toxicity

ODD = ("_pd_text", "_pm_email", "_pii_email", "_sc_text", "_found", "_row", "_toxicity", "toxicity", "row", "doc", "key", "at", "pages", "_key", "a.b")


def table(spark, rows):
    """(doc_id, text) with a column of each odd name."""
    df = spark.createDataFrame(rows, "doc_id long, text string")
    return df.select("*", *[F.lit(f"kept {c}").alias(c) for c in ODD])


def intact(df):
    rows = df.collect()
    assert rows and all(r[c] == f"kept {c}" for r in rows for c in ODD if c in df.columns)
    assert set(ODD) <= set(df.columns)
    return rows


def test_columns_of_any_name_are_kept(spark):
    passage = " ".join(f"word{i}" for i in range(40))
    docs = table(spark, [(1, "mail me@you.org or 4111 1111 1111 1112"), (2, f"x {passage} y"), (2, f"x {passage} y"), (None, None), (4, ""), (5, "secret = hG7kPq9ZxW3vB8nM2cR5tY end")])
    assert {r.text for r in intact(personal_data.mask(docs)) if r.doc_id == 1} == {"mail [EMAIL] or 4111 1111 1111 1112"}
    assert {r.text for r in intact(secrets.redact(docs)) if r.doc_id == 5} == {"[SECRET] end"}
    assert len(intact(secrets.find_secrets(docs))) == 6
    bench = spark.createDataFrame([(7, passage, "z")], "item_id long, text string, _found string")
    assert sorted(str(r.doc_id) for r in intact(decontaminate.decontaminate(docs, bench))) == ["1", "4", "5", "None"]
    kept = intact(ngram_join.keep_one(docs))
    assert sorted(str(r.doc_id) for r in kept) == ["1", "2", "4", "5", "None"]
    assert len(intact(sharding.shard_rows(docs, 3))) == 6


def test_stages_keep_columns_and_take_odd_rows(spark, tmp_path):
    for name, kind in (("labels", "doc_id long, quality int, toxic int"), ("benchmark", "item_id long, text string")):
        spark.createDataFrame([], kind).write.parquet(f"{tmp_path}/{name}.parquet")
    rows = [(None, None), (1, "a b c d e f"), (1, "a b c d e f"), (None, "a b c d e f"), (3, "a b c d e f"), (4, "me@you.org"), (5, "")]
    docs = table(spark, rows).withColumn("n_chars", F.length("text").cast("long"))
    docs.write.parquet(f"{tmp_path}/documents.parquet")
    out = intact(corpus_pipeline.run(spark, str(tmp_path)))
    assert sorted((str(r.doc_id), r.text) for r in out if r.text) == [("1", "a b c d e f"), ("4", "[EMAIL]")]
    assert len(out) == 4 and {r.n_chars for r in out if r.doc_id == 4} == {7}


def test_secrets_that_overlap_base_spans_or_hold_allowed_words(spark):
    rows = [(1, "key hG7+kPq9/ZxW3vBdeadbeefdeadbeef8nM2cR5tYuI0 end"), (2, "key hG7kPq9ZxW3vB8nM0000cR5tYuI0oLaSdF end"), (3, "key EXAMPLE0000000000xxxx1234567890 end"), (4, "key deadbeef0123456789abcdef end")]
    found = {r.doc_id: r for r in secrets.find_secrets(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert len(found[1].hex) == 1 and len(found[1].entropy) == 1 and found[1].entropy[0].start == 4
    assert len(found[2].entropy) == 1 and not found[3].entropy and len(found[4].hex) == 1 and not found[4].entropy
    red = {r.doc_id: r.text for r in secrets.redact(spark.createDataFrame(rows, "doc_id long, text string")).collect()}
    assert red[1] == red[2] == "key [SECRET] end" and red[3] == rows[2][1] and red[4] == "key [SECRET] end"


def test_texts_with_many_thousand_spans(spark):
    n = 3_000  # 260 kB with 9,000 spans
    text = "write to someone@place.example.org, call (212) 555-7890 or pay 4111 1111 1111 1111 ; é " * n
    small = text[: len(text) // n]
    docs = spark.createDataFrame([(1, text), (2, small)], "doc_id long, text string")
    model = personal_data.fit_span_model(docs.where("doc_id = 2"))
    began = time.time()
    got = {r.doc_id: r.text for r in personal_data.mask(docs, model).collect()}
    assert got[1] == got[2] * n and "[EMAIL]" in got[2] and "[CARD]" in got[2]
    assert time.time() - began < 90
    n = 10_000  # 600 kB with 20,000 spans
    secret = "token = hG7kPq9ZxW3vB8nM2cR5tYuI0o and 0123456789abcdef01 é; " * n
    began = time.time()
    red = secrets.redact(spark.createDataFrame([(1, secret)], "doc_id long, text string")).first().text
    assert red == "[SECRET] and [SECRET] é; " * n
    assert time.time() - began < 120


def test_empty_tables(spark):
    docs = table(spark, [(1, "a")]).limit(0)
    labels = spark.createDataFrame([], "doc_id long, toxic int")
    bench = spark.createDataFrame([], "item_id long, text string")
    assert toxicity.score_toxicity(docs, toxicity.fit_toxicity(docs, labels)).count() == 0
    lang = docs.withColumn("lang", F.lit("x"))
    assert language.predict_language(docs, language.fit_language(lang)).count() == 0
    assert ngram_join.classes(docs).count() == 0 and ngram_join.keep_one(docs).count() == 0
    assert decontaminate.find_overlaps(docs, bench).count() == 0 and secrets.find_secrets(docs).count() == 0
    assert cover_tree.search(spark.createDataFrame([], "vec_id long, embedding array<double>"), F.lit(True)).count() == 0
    assert archive.plan_records(spark.createDataFrame([], "page_id long, url string, html string")).count() == 0


def test_samples_are_bounded_whatever_the_labels(spark):
    from cellgraph.llm import sampling

    rows = spark.range(3000).select((F.col("id") % 3).alias("doc_id"), F.concat(F.lit("t"), "id").alias("text"), F.when(F.col("id") < 2700, "hot").otherwise(F.concat(F.lit("l"), "id")).alias("lang"))
    got = sampling.about(rows, "lang", 50, 1, ("doc_id", "text"))
    plan = got._jdf.queryExecution().executedPlan().toString()
    assert "hashpartitioning(lang" not in plan  # texts stay where they are
    per = {r.lang: r["count"] for r in got.groupBy("lang").count().collect()}
    assert 20 <= per["hot"] <= 90 and len(per) == 301
    assert len(sampling.collected(rows.select("lang", "text"))) == 3000
