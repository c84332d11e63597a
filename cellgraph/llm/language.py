"""Language of a text: sparse multinomial logistic regression on TF-IDF of character n-grams.

Characters are lowered, runs of other characters than letters become one space, and n-grams of 1 to 3
characters are hashed into buckets.  Document frequencies are counted over all rows that may teach; the weights
are trained on a bounded sample with the follow-the-regularised-leader rule for each coordinate and elastic-net
penalties, which leave most weights at zero; a temperature is fitted on rows of the sample that took no part in
the training.

Defined results: a null text or one without a letter is ``und`` with score 0; without a row that may teach every
text is ``und``; null languages teach nothing; languages are whatever values the table holds; of languages that
score the same the first in alphabetical order is given; repeated rows teach once and are each predicted; texts
are read whole whatever their length, but those above SAMPLE_CHARS are not in the sample; an empty table gives an
empty result; other columns are kept, and columns named lang_pred or score are replaced.
"""

from __future__ import annotations

import math
from collections.abc import Iterator
from dataclasses import dataclass
from functools import lru_cache

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.types import DoubleType, StringType, StructField

from cellgraph.llm.arrow import bounded_batches, with_made
from cellgraph.llm.sampling import SAMPLE_CHARS, about, collected, held_out

BUCKETS = 1 << 14
#: Documents of each language from which the weights are trained, about (see sampling.py for the bounds of all).
SAMPLE = 400
ALPHA, BETA, L1, L2, EPOCHS = 1.0, 1.0, 0.02, 0.01, 3
UNKNOWN = "und"


@lru_cache(1)
def _letters() -> np.ndarray:
    return np.fromiter((chr(c).isalpha() for c in range(0x110000)), bool, 0x110000)


def grams(text: str | None) -> np.ndarray:
    """Bucket counts of the n-grams of a whole text; empty if it has no letter."""
    codes = np.frombuffer((text or "").lower().encode("utf-32-le", "surrogatepass"), np.uint32)
    letter = _letters()[codes]
    if not letter.any():
        return np.zeros(0, np.int64)
    codes = np.where(letter, codes, 32)
    keep = np.ones(len(codes), bool)
    keep[1:] = letter[1:] | letter[:-1]
    codes = np.concatenate([np.array([32], np.uint32), codes[keep], np.array([32], np.uint32)])
    one = codes * np.uint32(2654435761)
    two = (one[:-1] ^ np.uint32(0x9E3779B9)) * np.uint32(2246822519) + one[1:]
    three = (two[:-1] ^ np.uint32(0x85EBCA6B)) * np.uint32(3266489917) + one[2:]
    mixed = np.concatenate([one, two, three])
    mixed = (mixed ^ (mixed >> np.uint32(15))) * np.uint32(2246822507)
    return np.bincount(mixed >> np.uint32(18), minlength=BUCKETS)


def _each(batches, column: int = 0) -> Iterator[tuple]:
    for batch in batches:
        for i in range(0, batch.num_rows, 512):
            part = batch.slice(i, 512)
            yield part, part.column(column).to_pylist()


def document_frequencies(docs: DataFrame, text_col: str = "text") -> tuple[np.ndarray, int]:
    """In how many texts each bucket occurs, and how many texts there are; one row from each task reaches the sum."""
    import pyarrow as pa

    bounded_batches(docs.sparkSession)

    def count(batches):
        df, n = np.zeros(BUCKETS, np.int64), 0
        for _, texts in _each(batches):
            for t in texts:
                if len(g := grams(t)):
                    df += g > 0
                    n += 1
        where = np.flatnonzero(df)
        yield pa.RecordBatch.from_arrays([pa.array([-1, *where.tolist()], pa.int32()), pa.array([n, *df[where].tolist()], pa.int64())], ["bucket", "n"])

    # At most BUCKETS + 1 rows reach the driver, after a map-side combined sum.
    rows = docs.select(text_col).mapInArrow(count, "bucket int, n bigint").groupBy("bucket").agg(F.sum("n").alias("n")).collect()
    df = np.zeros(BUCKETS, np.int64)
    total = 0
    for bucket, n in rows:
        if bucket < 0:
            total = n
        else:
            df[bucket] = n
    return df, total


@dataclass(frozen=True)
class LanguageModel:
    languages: tuple[str, ...]
    idf: np.ndarray
    weights: np.ndarray
    bias: np.ndarray
    temperature: float

    def logits(self, counts: np.ndarray) -> np.ndarray:
        at, x = tf_idf(counts, self.idf)
        return x @ self.weights[at] + self.bias

    def predict(self, text: str | None) -> tuple[str, float]:
        counts = grams(text)
        if not len(counts) or not self.languages:
            return UNKNOWN, 0.0
        z = self.logits(counts) / self.temperature
        p = np.exp(z - z.max())
        k = int(p.argmax())
        return self.languages[k], float(p[k] / p.sum())


def tf_idf(counts: np.ndarray, idf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Buckets and values (1 + log tf) * idf of unit length."""
    at = np.flatnonzero(counts)
    x = (1 + np.log(counts[at])) * idf[at]
    return at, x / max(1e-12, math.sqrt(float(x @ x)))


def train(rows: list[tuple[np.ndarray, np.ndarray, int]], classes: int) -> tuple[np.ndarray, np.ndarray]:
    """Follow the regularised leader on (buckets, values, class) rows; weights (sparse in effect) and bias."""
    z, n = np.zeros((BUCKETS + 1, classes)), np.zeros((BUCKETS + 1, classes))

    def weights(zz, nn):
        return np.where(abs(zz) <= L1, 0.0, -(zz - np.sign(zz) * L1) / ((BETA + np.sqrt(nn)) / ALPHA + L2))

    rng = np.random.default_rng(7)
    for _ in range(EPOCHS):
        for i in rng.permutation(len(rows)):
            at, x, y = rows[i]
            at, x = np.append(at, BUCKETS), np.append(x, 1.0)
            zz, nn = z[at], n[at]
            w = weights(zz, nn)
            s = x @ w
            p = np.exp(s - s.max())
            p /= p.sum()
            p[y] -= 1
            g = x[:, None] * p
            more = nn + g * g
            z[at] = zz + g - (np.sqrt(more) - np.sqrt(nn)) / ALPHA * w
            n[at] = more
    w = weights(z, n)
    return w[:-1], w[-1]


def fit_temperature(logits: np.ndarray, y: np.ndarray) -> float:
    """The temperature of least negative log likelihood, by golden-section search on its logarithm."""

    def loss(u: float) -> float:
        s = logits / math.exp(u)
        s = s - s.max(axis=1, keepdims=True)
        return float((np.log(np.exp(s).sum(axis=1)) - s[np.arange(len(y)), y]).mean())

    lo, hi, r = -3.0, 3.0, (math.sqrt(5) - 1) / 2
    for _ in range(40):
        a, b = hi - r * (hi - lo), lo + r * (hi - lo)
        lo, hi = (lo, b) if loss(a) <= loss(b) else (a, hi)
    return math.exp((lo + hi) / 2)


def fit_language(docs: DataFrame, sample: int = SAMPLE) -> LanguageModel:
    """Fit on (doc_id, text, lang); frequencies over all rows that may teach, weights on about ``sample`` a language."""
    teach = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out()).select("doc_id", "text", "lang")
    df, total = document_frequencies(teach)
    idf = np.log((1 + total) / (1 + df)) + 1
    fit = teach.where(F.length("text") <= SAMPLE_CHARS)
    rows = sorted((r.lang, r.text) for r in collected(about(fit, "lang", sample, 23, ("doc_id", "text")).select("lang", "text")))
    languages = tuple(sorted({lang for lang, _ in rows}))
    data = [(*tf_idf(g, idf), languages.index(lang)) for lang, text in rows if len(g := grams(text))]
    held = data[::5] if len(data) >= 20 else []
    weights, bias = train([d for i, d in enumerate(data) if i % 5 or not held], max(1, len(languages)))
    temperature = 1.0
    if held and len(languages) > 1:
        temperature = fit_temperature(np.array([x @ weights[at] + bias for at, x, _ in held]), np.array([y for *_, y in held]))
    return LanguageModel(languages if data else (), idf, weights, bias, temperature)


def predict_language(docs: DataFrame, model: LanguageModel, text_col: str = "text") -> DataFrame:
    """``docs`` with lang_pred and score; columns of these names are replaced."""
    import pyarrow as pa

    shared = docs.sparkSession.sparkContext.broadcast(model)  # BUCKETS numbers for each language

    def setup():
        m = shared.value

        def make(texts: list) -> list:
            got = [m.predict(t) for t in texts]
            return [pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())]

        return make

    return with_made(docs, text_col, [StructField("lang_pred", StringType()), StructField("score", DoubleType())], setup)


def op6_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang")
    found = predict_language(docs.select("doc_id", "text"), fit_language(docs))
    return found.select("doc_id", held_out().alias("held_out"), "lang_pred", "score")
