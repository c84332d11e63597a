"""Held-out accuracy of the trained operators, and their defined results on odd rows."""

import zlib

import pytest
from pyspark.sql import functions as F

from cellgraph.llm import language, toxicity
from cellgraph.llm.sampling import held_out

BIG = "/root/testdata/sf0.1"


def test_held_out_rule(spark):
    got = {r.doc_id: r.h for r in spark.range(50).withColumnRenamed("id", "doc_id").select("doc_id", held_out().alias("h")).collect()}
    assert got == {i: zlib.crc32(str(i).encode()) % 5 == 0 for i in range(50)}


def test_toxicity_on_held_out_rows(spark):
    labels = {r.doc_id: r.toxic for r in spark.read.parquet(f"{BIG}/labels.parquet").collect()}
    rows = [r for r in toxicity.op3_toxicity(spark, BIG).collect() if r.held_out and r.doc_id in labels]
    toxic, plain = [r for r in rows if labels[r.doc_id]], [r for r in rows if not labels[r.doc_id]]
    assert sum(r.predicted for r in toxic) > 0.75 * len(toxic)
    assert sum(r.predicted for r in plain) < 0.02 * len(plain)
    assert all(0 <= r.score <= 1 and r.predicted == (r.score >= 0.5) for r in rows)


def test_toxicity_of_odd_rows(spark):
    rows = [(i, "plain words about nothing much " * 5 + str(i), 0) for i in range(60)] + [(100 + i, f"you {'awfulword'} people {i} words about", 1) for i in range(60)]
    docs = spark.createDataFrame([(i, t, "keep") for i, t, _ in rows] + [(900, None, "k"), (901, "", "k"), (None, "awfulword awfulword", "k"), (902, "z" * 200_000, "k")], "doc_id long, text string, score string")
    labels = spark.createDataFrame([(i, y) for i, _, y in rows] + [(0, 0), (7, None)], "doc_id long, toxic int")
    model = toxicity.fit_toxicity(docs, labels)
    got = {r.doc_id: r.score for r in toxicity.score_toxicity(docs, model).collect()}
    assert got[None] > 0.5 > got[3] and 0 <= got[900] == got[901] < 0.5 and len(got) == 124
    assert toxicity.fit_toxicity(docs, labels.where("toxic = 0")) is None
    assert {r.score for r in toxicity.score_toxicity(docs, None).collect()} == {0.0}
    assert toxicity.score_toxicity(docs.limit(0), model).count() == 0


def test_language_on_held_out_rows(spark):
    docs = {r.doc_id: r.lang for r in spark.read.parquet(f"{BIG}/documents.parquet").select("doc_id", "lang").collect()}
    rows = [r for r in language.op6_language(spark, BIG).collect() if r.held_out]
    assert sum(r.lang_pred == docs[r.doc_id] for r in rows) > 0.98 * len(rows)


def test_language_of_odd_rows(spark):
    rows = [(i, ("the cat and the dog " if i % 2 else "der hund und die katze ") * 3, "en" if i % 2 else "de") for i in range(60)]
    docs = spark.createDataFrame([*rows, (70, None, "en"), (71, "123 !?", None), (72, "", "de"), (None, "the dog", None)], "doc_id long, text string, lang string")
    model = language.fit_language(docs)
    got = {r.doc_id: (r.lang_pred, r.score) for r in language.predict_language(docs.drop("lang"), model).collect()}
    assert got[70] == got[71] == got[72] == ("und", 0.0) and got[None][0] == "en" and got[2][0] == "de"
    assert (model.weights == 0).mean() > 0.5 and model.temperature > 0
    none = language.fit_language(docs.withColumn("lang", F.lit(None).cast("string")))
    assert {r.lang_pred for r in language.predict_language(docs, none).collect()} == {"und"}
    assert language.predict_language(docs.limit(0), model).count() == 0


def test_frequencies_cover_every_row(spark):
    docs = spark.createDataFrame([(i, "abc") for i in range(25)] + [(99, None)], "doc_id long, text string")
    df, total = language.document_frequencies(docs)
    assert total == 25 and df.max() == 25 and pytest.approx(df[df > 0].min()) == 25


def plain_score(text, model):
    """Toxicity of a text, written from its description alone: windows, two dictionaries, evidence, calibration."""
    import math
    import re

    import zstandard

    words = re.findall(r"[^\W_]+", (text or "").lower())
    starts = range(0, len(words), toxicity.STRIDE) if words else []
    total, n = 0.0, 0
    for i in starts:
        if i and i + toxicity.WINDOW - toxicity.STRIDE >= len(words):
            break  # the window before reaches the end
        window = b"".join(b"\x01\x02\x03" + w.encode() for w in words[i : i + toxicity.WINDOW])
        size = []
        for content in (model.ordinary, model.toxic):
            c = zstandard.ZstdCompressor(level=toxicity.LEVEL, dict_data=zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_content_size=False, write_checksum=False, write_dict_id=False)
            size.append(len(c.compress(window)))
        total += model.evidence[min(max(size[0] - size[1], -1), toxicity.MOST_SAVED) + 1]
        n += 1
    a, b, c = model.calibration
    return 1 / (1 + math.exp(-(a * min(max(total, -20), 20) / 5 + b * total / max(n, 1) + c)))


def test_toxicity_scores_against_a_plain_version(spark):
    small = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text")
    model = toxicity.fit_toxicity(docs, spark.read.parquet(f"{small}/labels.parquet"))
    got = {r.doc_id: r.score for r in toxicity.op3_toxicity(spark, small).collect()}
    rows = docs.collect()
    assert len(rows) == len(got)
    for r in rows[::8]:
        assert got[r.doc_id] == pytest.approx(plain_score(r.text, model), abs=1e-9)


def plain_language(text, model):
    """Language of a text by dictionaries of n-grams, from the description of the features alone."""
    import math

    import numpy as np

    kept, space = [" "], False
    for c in (text or "").lower():
        if c.isalpha() or not space:
            kept.append(c if c.isalpha() else " ")
        space = not c.isalpha()
    if not any(c != " " for c in kept):
        return "und", 0.0
    kept = "".join(kept) + " "
    mask, counts = 0xFFFFFFFF, {}
    one = lambda c: ord(c) * 2654435761 & mask
    two = lambda s: ((one(s[0]) ^ 0x9E3779B9) * 2246822519 + one(s[1])) & mask
    three = lambda s: ((two(s[:2]) ^ 0x85EBCA6B) * 3266489917 + one(s[2])) & mask
    for n, f in ((1, one), (2, two), (3, three)):
        for i in range(len(kept) - n + 1):
            h = f(kept[i : i + n])
            at = ((h ^ (h >> 15)) * 2246822507 & mask) >> 18
            counts[at] = counts.get(at, 0) + 1
    x = {at: (1 + math.log(k)) * model.idf[at] for at, k in counts.items()}
    length = math.sqrt(sum(v * v for v in x.values()))
    z = sum((v / length * model.weights[at] for at, v in x.items()), np.zeros(len(model.languages))) + model.bias
    p = np.exp((z - z.max()) / model.temperature)
    return model.languages[int(p.argmax())], float(p.max() / p.sum())


def test_languages_against_a_plain_version(spark):
    small = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{small}/documents.parquet").select("doc_id", "text", "lang")
    model = language.fit_language(docs)
    got = {r.doc_id: r for r in language.op6_language(spark, small).collect()}
    for r in docs.collect()[::8]:
        name, score = plain_language(r.text, model)
        assert got[r.doc_id].lang_pred == name and got[r.doc_id].score == pytest.approx(score, abs=1e-6)
