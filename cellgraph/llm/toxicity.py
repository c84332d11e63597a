"""Toxicity by compression distance: windows of a text are compressed with two zstandard dictionaries.

Both are trained on a bounded sample of labelled rows.  The ordinary dictionary holds the words that ordinary
text uses most.  The toxic one holds what toxic text has and ordinary text lacks: word beginnings chosen one by
one by the likelihood ratio of their document counts, a document weighing less each time a chosen one covers
it; behind them stands the same ordinary content, at the same distances, so that a window without toxic parts
compresses to the same length with both.  Words are written behind a three-byte mark in dictionaries and
windows, so that a match always starts at a word and lengthens by the toxic beginning.

A window says how many bytes the toxic dictionary saves.  On the sample, the share of windows with each saving
in toxic and in ordinary texts gives its weight of evidence; the mean and the sum of a text's evidence enter a
logistic calibration whose threshold is a probability of one half.

Defined results: null and empty texts, and texts without a word, have no windows and get the score that the
calibration gives to no evidence; without labels of both kinds every score is 0; null labels teach nothing; of
several labels of one document each counts once; repeated rows teach once and are each scored; equal texts have
equal scores; texts are scored whole whatever their length, but those above SAMPLE_CHARS are not in the sample; an
empty table gives an empty result; other columns are kept, and one named like the score is replaced.
"""

from __future__ import annotations

import math
import re
from collections import Counter
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StructField

from cellgraph.llm.arrow import with_made
from cellgraph.llm.sampling import SAMPLE_CHARS, about, collected, held_out

#: Labelled documents of each class from which the model is fitted, about.
SAMPLE = 1500
#: Words of a window, and from one window to the next.
WINDOW, STRIDE = 12, 6
LEVEL = 7
MARK = "\x01\x02\x03"
ORDINARY_WORDS, ORDINARY_BYTES = 3000, 24_000
SEGMENTS = 64
#: Least likelihood ratio (twice its logarithm) for a segment.
LEAST_RATIO = 14.0
#: How much more an ordinary text called toxic counts in the calibration than a toxic one that is missed.
ORDINARY_WEIGHT = 3
#: Savings are counted from -1 to this; beyond, as this.
MOST_SAVED = 6
WORD = re.compile(r"[^\W_]+")


@dataclass(frozen=True)
class ToxicityModel:
    ordinary: bytes
    toxic: bytes
    evidence: tuple[float, ...]
    calibration: tuple[float, float, float]


def marked(words) -> bytes:
    return "".join([MARK + w for w in words]).encode()


def windows(text: str | None):
    """Marked windows of the whole text; the last one ends with the text."""
    words = WORD.findall((text or "").lower())
    for i in range(0, max(len(words) - (WINDOW - STRIDE), min(len(words), 1)), STRIDE):
        yield marked(words[i : i + WINDOW])


def compressors(model: ToxicityModel):
    import zstandard

    out = []
    for content in (model.ordinary, model.toxic):
        d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        d.precompute_compress(level=LEVEL)
        out.append(zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False).compress)
    return out


def savings(text: str | None, pair) -> list[int]:
    """Bytes that the toxic dictionary saves in each window, as places in the evidence table."""
    plain, toxic = pair
    return [max(-1, min(MOST_SAVED, len(plain(w)) - len(toxic(w)))) + 1 for w in windows(text)]


def _ratio(a: float, n: int, b: float, m: int) -> float:
    """Twice the log likelihood ratio of shares a / n and b / m against a common share; 0 if a's is not larger."""
    if a / n <= b / m:
        return 0.0
    own = lambda k, of, p: (k * math.log(p) if k > 0 else 0.0) + ((of - k) * math.log(1 - p) if of - k > 1e-9 else 0.0)
    p = (a + b) / (n + m)
    return 2 * (own(a, n, a / n) + own(b, m, b / m) - own(a, n, p) - own(b, m, p))


def _beginnings(words: set[str]) -> set[str]:
    return {w[:k] for w in words for k in range(3, min(len(w), 9) + 1)} | {w + "\n" for w in words}


def choose_segments(toxic: list[set[str]], ordinary: list[set[str]]) -> list[str]:
    """Word beginnings (whole words end with a line feed) that mark toxic texts."""
    n, m = len(toxic), len(ordinary)
    in_toxic, in_ordinary = Counter(), Counter()
    for words in toxic:
        in_toxic.update(_beginnings(words))
    for words in ordinary:
        in_ordinary.update(_beginnings(words))
    ranked = sorted(((_ratio(a, n, in_ordinary[s], m), s) for s, a in in_toxic.items() if a >= 3), reverse=True)[:4000]
    left = {s for r, s in ranked if r >= LEAST_RATIO}
    holders: dict[str, list[int]] = {s: [] for s in left}
    for i, words in enumerate(toxic):
        for s in _beginnings(words) & left:
            holders[s].append(i)
    weight, chosen = [1.0] * n, []
    while left and len(chosen) < SEGMENTS:
        gain = {s: _ratio(sum(weight[i] for i in holders[s]), n, in_ordinary[s], m) for s in left}
        top = max(gain.values())
        if top < LEAST_RATIO:
            break
        best = max((s for s in left if gain[s] >= 0.97 * top), key=lambda s: (len(s), gain[s], s))
        chosen.append(best)
        for i in holders[best]:
            weight[i] *= 0.6
        stem = best.rstrip("\n")
        left = {s for s in left if gain[s] >= LEAST_RATIO and not s.startswith(stem)}
    return chosen


def _logistic(rows: list[tuple[tuple[float, ...], int, float]]) -> tuple[float, ...]:
    import numpy as np

    x = np.array([(*f, 1.0) for f, _, _ in rows])
    y, share = np.array([y for _, y, _ in rows], float), np.array([s for _, _, s in rows])
    w = np.zeros(x.shape[1])
    for _ in range(50):  # Newton steps, with a ridge of 1
        p = 1 / (1 + np.exp(-np.clip(x @ w, -40, 40)))
        g = x.T @ (share * (p - y)) + w
        h = (x * (share * p * (1 - p))[:, None]).T @ x + np.eye(len(w))
        step = np.linalg.solve(h, g)
        w -= np.clip(step, -2, 2)
        if abs(step).max() < 1e-8:
            break
    return tuple(map(float, w))


def features(text_savings: list[int], evidence: tuple[float, ...]) -> tuple[float, float]:
    total = sum(evidence[s] for s in text_savings)
    return max(-20.0, min(20.0, total)) / 5, total / max(1, len(text_savings))


def fit_texts(texts: list[tuple[str | None, int]]) -> ToxicityModel | None:
    """Model of (text, label) rows.  Dictionaries come from two thirds of them, evidence and calibration from the rest."""
    texts = sorted(set(texts), key=lambda r: (r[1], r[0] or ""))
    first, rest = [r for i, r in enumerate(texts) if i % 3], [r for i, r in enumerate(texts) if i % 3 == 0]
    words = {label: [set(WORD.findall((t or "").lower())) for t, y in first if y == label] for label in (0, 1)}
    if not words[0] or not words[1] or len({y for _, y in rest}) < 2:
        return None
    segments = choose_segments(words[1], words[0])
    common = Counter(w for t, y in first if y == 0 for w in WORD.findall((t or "").lower()))
    ordinary = marked([w for w, _ in sorted(common.items(), key=lambda e: (-e[1], e[0]))[:ORDINARY_WORDS]][::-1])[-ORDINARY_BYTES:] or b"\0" * 8
    model = ToxicityModel(ordinary, marked(s.rstrip("\n") for s in segments) + ordinary, (), (0.0, 0.0, 0.0))
    pair = compressors(model)
    counts, seen = {0: [1.0] * (MOST_SAVED + 2), 1: [1.0] * (MOST_SAVED + 2)}, []
    for t, y in rest:
        s = savings(t, pair)
        seen.append((s, y))
        for k in s:
            counts[y][k] += 1
    evidence = [math.log(b / sum(counts[1])) - math.log(a / sum(counts[0])) for a, b in zip(counts[0], counts[1], strict=True)]
    of = Counter(y for _, y in seen)
    return ToxicityModel(model.ordinary, model.toxic, tuple(evidence), _logistic([(features(s, tuple(evidence)), y, (1 if y else ORDINARY_WEIGHT) / of[y] * len(seen) / 2) for s, y in seen]))


def fit_toxicity(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> ToxicityModel | None:
    """Fit on about ``sample`` documents of each label, none of them held out.  Both sides of the join are read whole; the chosen labels are bounded by ``sample`` and broadcast."""
    known = labels.where(F.col("toxic").isin(0, 1) & ~held_out()).select("doc_id", F.col("toxic").alias("_toxic")).distinct()
    chosen = about(known, "_toxic", sample, 11)
    texts = docs.select("doc_id", "text").where(F.coalesce(F.length("text"), F.lit(0)) <= SAMPLE_CHARS)
    rows = collected(texts.join(F.broadcast(chosen), "doc_id").select("text", "_toxic"))
    return fit_texts([(r[0], int(r[1])) for r in rows])


def score_text(text: str | None, model: ToxicityModel, pair) -> float:
    a, b, c = model.calibration
    x, y = features(savings(text, pair), model.evidence)
    return 1 / (1 + math.exp(-max(-40.0, min(40.0, a * x + b * y + c))))


def score_toxicity(docs: DataFrame, model: ToxicityModel | None, text_col: str = "text", out: str = "score") -> DataFrame:
    """``docs`` with a score from 0 to 1; a column of its name is replaced."""
    if model is None:
        return docs.drop(out).withColumn(out, F.lit(0.0))
    import pyarrow as pa

    def setup():
        pair = compressors(model)
        return lambda texts: [pa.array([score_text(t, model, pair) for t in texts], pa.float64())]

    return with_made(docs, text_col, [StructField(out, DoubleType())], setup)


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    model = fit_toxicity(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    return score_toxicity(docs, model).select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))
