import random
import re

import numpy as np
import pytest
from pyspark.sql import functions as F

from cellgraph.llm import ngram_join, ngrams


def words(text):
    return re.sub(r"[^\w]|_", " ", (text or "").lower()).split()


def grams(text, n=5):
    w = words(text)
    return {tuple(w[i : i + n]) for i in range(max(1, len(w) - n + 1))} if w else set()


def brute(rows):
    """Links and components over all pairs of rows."""
    sets = [grams(t) for _, t in rows]
    links, parent = [0] * len(rows), list(range(len(rows)))

    def find(i):
        while parent[i] != i:
            i = parent[i]
        return i

    for i in range(len(rows)):
        for j in range(i):
            if sets[i] and sets[j] and len(sets[i] & sets[j]) >= 0.8 * len(sets[i] | sets[j]) - 1e-9:
                links[i] += 1
                links[j] += 1
                parent[find(i)] = find(j)
    root = [find(i) for i in range(len(rows))]
    least = {}
    for (d, _), r in zip(rows, root):
        if d is not None:
            least[r] = min(least.get(r, d), d)
    return sorted(((d, least.get(r) if s else d, n) for (d, _), r, n, s in zip(rows, root, links, sets)), key=str)


def planted():
    rng = random.Random(4)
    vocabulary = ["".join(rng.choice("abcdefghij") for _ in range(5)) for _ in range(400)]
    rows, doc = [], 100_000
    for size in (60, 12, 5, 3):
        base = [rng.choice(vocabulary) for _ in range(120)]
        for _ in range(size):
            copy = list(base)
            for _ in range(rng.randrange(4)):
                copy[rng.randrange(len(copy))] = rng.choice(vocabulary)
            rows.append((doc, " ".join(copy)))
            doc += 1
    rows += [(doc + i, "one, two") for i in range(3)] + [(doc + 9, "One two!")]
    rows += [(None, "x y z"), (None, "x y z"), (7, None), (8, ""), (9, "..."), (doc + 20, "a b c d e f g h"), (doc + 20, "a b c d e f g h")]
    return rows


def table(spark, sf, extra):
    plain = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    return plain.unionByName(spark.createDataFrame(extra, "doc_id long, text string")).withColumn("unit", F.lit("clash"))


def test_all_links(spark, sf):
    docs = table(spark, sf, planted())
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = sorted(((r.doc_id, r.class_id, r.n_links) for r in ngram_join.classes(docs).collect()), key=str)
    assert got == brute(rows)


@pytest.mark.parametrize(("name", "value"), [("BLOCK", 16), ("BLOCK_GRAMS", 900)])
def test_blocks_and_chunks(spark, sf, monkeypatch, name, value):
    monkeypatch.setattr(ngram_join, name, value)
    docs = table(spark, sf, planted()).where("doc_id >= 100000")
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    got = sorted(((r.doc_id, r.class_id, r.n_links) for r in ngram_join.classes(docs).collect()), key=str)
    assert got == brute(rows)


def test_keep_one(spark, sf):
    docs = table(spark, sf, planted())
    kept = ngram_join.keep_one(docs)
    assert kept.columns == docs.columns
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    classes = {c for _, c, _ in brute([r for r in rows if grams(r[1]) and r[0] is not None])}
    got = [(r.doc_id, r.text) for r in kept.collect()]
    assert {d for d, t in got if grams(t) and d is not None} == classes
    assert sum(not grams(t) for _, t in got) == sum(not grams(t) for _, t in rows)
    assert len(got) == len(classes) + 1 + sum(not grams(t) for _, t in rows)


def test_empty(spark, sf):
    docs = table(spark, sf, []).limit(0)
    assert ngram_join.classes(docs).count() == 0 and ngram_join.keep_one(docs).count() == 0


def test_gram_sets_tell_texts_apart():
    rng = random.Random(2)
    texts = [" ".join(rng.choice(["a", "b", "ab", "ba", "aa"]) for _ in range(rng.randrange(1, 30))) for _ in range(400)]
    seen = {}
    for t in texts:
        mine = ngrams.gram_set(t)
        assert len(mine) == len(grams(t))
        for g, h in zip(sorted(grams(t)), [int(ngrams.gram_set(" ".join(g))[0]) for g in sorted(grams(t))]):
            assert seen.setdefault(h, g) == g and np.uint64(h) in mine


def test_recall_of_the_bands_is_what_they_were_chosen_for():
    """Pairs of sets at and above the threshold meet in a band as often as the arithmetic says."""
    rng = np.random.default_rng(8)
    bands = ngrams.bands_for(ngram_join.THRESHOLD, ngram_join.RECALL, ngram_join.ROWS)
    met = total = 0
    for share in (0.8, 0.82, 0.9):
        for _ in range(700):
            n = int(rng.integers(40, 200))
            common = int(np.ceil(share * n))
            grams = rng.integers(0, 2**63, 2 * n - common, dtype=np.uint64)
            a, b = np.unique(grams[:n]), np.unique(np.concatenate([grams[:common], grams[n:]]))
            if len(np.intersect1d(a, b)) >= 0.8 * len(np.union1d(a, b)):
                total += 1
                met += bool((ngrams.band_hashes(a, bands, ngram_join.ROWS) == ngrams.band_hashes(b, bands, ngram_join.ROWS)).any())
    assert total > 600 and met >= 0.997 * total


def test_star_centres_in_slices(spark, monkeypatch):
    monkeypatch.setattr(ngram_join, "HUB_LINKS", 5)
    pairs = [(0, i) for i in range(1, 60)] + [(i, i + 1) for i in range(100, 140)] + [(200, 300), (300, 59)]
    got = {r.node: r.root for r in ngram_join.components(spark.createDataFrame(pairs, "a long, b long"), "a", "b").collect()}
    assert got == {**dict.fromkeys([*range(60), 200, 300], 0), **dict.fromkeys(range(100, 141), 100)}
