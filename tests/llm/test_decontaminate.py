import random
import re

from pyspark.sql import functions as F

from cellgraph.llm import decontaminate as dc


def words(text):
    return re.sub(r"[^\w]|_", " ", (text or "").lower()).split()


def score(item, doc):
    """Best stretch over all alignments of two word lists."""
    best = 0
    for offset in range(-len(item), len(doc)):
        now = 0
        for k in range(max(0, -offset), min(len(item), len(doc) - offset)):
            now = max(now, 0) + (1 if item[k] == doc[k + offset] else -dc.PENALTY)
            best = max(best, now)
    return best


def test_planted_and_given_passages(spark, sf):
    rng = random.Random(1)
    bench = spark.read.parquet(f"{sf}/benchmark.parquet").unionByName(spark.createDataFrame([(900, "just four short words"), (901, None), (902, "")], "item_id long, text string"))
    items = {r.item_id: r.text for r in bench.collect()}
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{sf}/documents.parquet").collect()][:120]
    long = max((t for t in items.values() if t), key=len)
    cut = long.split()
    swapped = " ".join("zzz" if i % 9 == 8 else w for i, w in enumerate(cut))
    filler = " ".join(rng.choice(["lorem", "ipsum", "dolor", "sit"]) for _ in range(300))
    rows += [(90001, filler + " " + long + " " + filler), (90002, filler + " " + swapped), (90003, filler), (90004, "so JUST four, short words!"), (90005, None), (90006, ""), (90001, filler + " " + long + " " + filler), (None, long)]
    docs = spark.createDataFrame(rows, "doc_id long, text string").withColumn("item_id", F.lit(1))
    got = {(r.doc_id, r.item_id) for r in dc.find_overlaps(docs, bench).collect()}
    want = set()
    for d, t in rows:
        for i, b in items.items():
            w = words(b)
            if w and score(w, words(t)) >= min(dc.ENOUGH, dc.LEAST_SHARE * len(w)):
                want.add((d, i))
    assert got == want
    assert {90001, 90002, 90004, None} <= {d for d, _ in got} and not {90003, 90005, 90006} & {d for d, _ in got}
    kept = dc.decontaminate(docs, bench)
    assert kept.columns == docs.columns
    assert {r.doc_id for r in kept.collect()} == {d for d, _ in rows} - {d for d, _ in got}
    assert dc.find_overlaps(docs.limit(0), bench).count() == 0 and dc.find_overlaps(docs, bench.limit(0)).count() == 0


def test_short_items_with_a_word_replaced_or_missing(spark):
    items = {n: [f"w{n}x{k}" for k in range(n)] for n in range(1, dc.SPAN)}
    texts = []
    for w in items.values():
        texts += [w, w[1:], w[:-1], w[2:-1]] + [[*w[:k], "other", *w[k + 1 :]] for k in range(len(w))] + [[*w[:k], *w[k + 1 :]] for k in range(len(w))]
    rows = [(i, " ".join(["lorem", *t, "ipsum"])) for i, t in enumerate(texts)] + [(1000 + i, " ".join(t)) for i, t in enumerate(texts)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    bench = spark.createDataFrame([(n, " ".join(w)) for n, w in items.items()], "item_id long, text string")
    got = {(r.doc_id, r.item_id, r.score) for r in dc.find_overlaps(docs, bench).collect()}
    scores = {(d, n): score(w, words(t)) for d, t in rows for n, w in items.items()}
    assert got == {(*k, s) for k, s in scores.items() if s >= dc.LEAST_SHARE * k[1]}
    assert scores[next(d for d, t in rows if "w10x4 other w10x6" in t), 10] == 6


def test_recall_of_seeds_on_passages_with_replaced_words():
    """Share of accepted alignments that have a seed: all masks are tried on random passages with words replaced."""
    rng = random.Random(6)
    found = accepted = 0
    for _ in range(20_000):
        n = rng.randrange(dc.SPAN, 60)
        same = [rng.random() > rng.choice([0.0, 0.05, 0.1, 0.15]) for _ in range(n)]
        now = best = 0
        for s in same:
            now = max(now, 0) + (1 if s else -dc.PENALTY)
            best = max(best, now)
        if best >= min(dc.ENOUGH, dc.LEAST_SHARE * n):
            accepted += 1
            found += any(all(same[i + k] for k in mask) for mask in dc.MASKS for i in range(n - max(mask)))
    assert accepted > 5000 and found >= 0.999 * accepted
