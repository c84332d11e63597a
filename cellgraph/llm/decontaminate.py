"""Benchmark decontamination by spaced seeds, in built-in functions.

A mask looks at some of the words of a short stretch and ignores the others, so a stretch keeps its hash when an
ignored word is replaced.  Every stretch of every benchmark item is hashed under each mask, and so is every
stretch of every training text whose words all occur in the benchmark (a bitmap of its words tells); equal hashes meet in a join and name an alignment (document, item, offset between them).  Each alignment
is then verified on the words: +1 for a word that agrees, -PENALTY for one that does not, and the best stretch of
the overlap must score ``least_score`` of the item.  Items shorter than a mask are hashed
in every stretch of so many words in a row as each alignment that can score ``least_score`` of them must hold.

The hash table of the benchmark is broadcast if it has at most ``BROADCAST_ROWS`` rows; a larger benchmark is
joined by a shuffle on the hash, where hits are one row for each alignment and task before they are brought
together.

Defined results: null and empty texts and items have no words and match nothing; repeated rows of one document
are one document; equal items of different ids are each reported; an empty table of either kind gives no rows.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.llm.ngrams import normalised
from cellgraph.runtime.staging import small_enough, stage

# Which words of a stretch each mask looks at.
MASKS = ((0, 1, 2, 3, 4, 5), (0, 1, 3, 4, 6, 8), (0, 2, 5, 6, 9, 10))
SPAN = 1 + max(map(max, MASKS))
PENALTY = 3
#: A verified stretch scores at least this share of the item's words, and need not score more than ENOUGH.
LEAST_SHARE, ENOUGH = 0.6, 24
BROADCAST_ROWS = 500_000
#: Bits of the bitmap of the benchmark's words.
BITS = 1 << 20


def words(text: Column) -> Column:
    """Hashes of the words of a text; none for null."""
    clean = normalised(text)
    return F.when(clean == "", F.lit([]).cast("array<bigint>")).otherwise(F.transform(F.split(clean, " "), lambda w: F.xxhash64(w)))


def word_bits(items: DataFrame) -> Column:
    """A bitmap of the words of the items, of one size whatever their number: a word whose bit is off is in no item."""
    slot = F.col("h").bitwiseAND(F.lit(BITS - 1))
    parts = items.select(F.explode("w").alias("h")).groupBy(F.shiftright(slot, 6).alias("at")).agg(F.bit_or(F.expr("shiftleft(1L, CAST(h & 63 AS INT))")).alias("bits"))
    full = dict(parts.collect())  # at most BITS / 64 rows
    return F.from_json(F.lit(json.dumps([full.get(i, 0) for i in range(BITS // 64)])), "array<bigint>")


def known_words(w: Column, bits: Column) -> Column:
    """The hashes of ``w`` with null for every word that is in no item."""
    lookup = lambda h: F.call_function("shiftright", F.get(bits, F.shiftright(h.bitwiseAND(F.lit(BITS - 1)), 6).cast("int")), h.bitwiseAND(F.lit(63)).cast("int"))
    return F.transform(w, lambda h: F.when(lookup(h).bitwiseAND(F.lit(1).cast("bigint")) == 1, h))


def placed_seeds(known: Column, mask: tuple[int, ...], m: int) -> Column:
    """(at, seed) of each stretch under mask number ``m`` all of whose words are known; no other can meet an item."""

    def whole(i: Column) -> Column:
        test = F.get(known, i + mask[0]).isNotNull()
        for k in mask[1:]:
            test = test & F.get(known, i + k).isNotNull()
        return test

    at = F.when(F.size(known) > max(mask), F.sequence(F.lit(0), F.size(known) - 1 - max(mask))).otherwise(F.lit([]).cast("array<int>"))
    return F.transform(F.filter(at, whole), lambda i: F.struct(i.alias("at"), F.xxhash64(F.xxhash64(*[F.get(known, i + k) for k in mask]), F.lit(m)).alias("seed")))


def seeds(w: Column, mask: tuple[int, ...]) -> Column:
    """Hash of each stretch under the mask, in order; none if the text is shorter than the mask."""
    last = F.size(w) - max(mask)
    at = F.when(last > 0, F.sequence(F.lit(0), last - 1)).otherwise(F.lit([]).cast("array<int>"))
    return F.transform(at, lambda i: F.xxhash64(*[F.get(w, i + k) for k in mask]))


def run_length(n: int, least_share: float) -> int:
    """Words in a row that agree in every alignment that scores enough of an item of ``n`` words.

    ``x`` words that differ need ``least + PENALTY * x`` that agree, all of them within the item, and leave those in
    x + 1 runs, the longest of which is at least their mean.
    """
    least = max(1, math.ceil(min(ENOUGH, least_share * n)))
    return min(-(-(least + PENALTY * x) // (x + 1)) for x in range(max(0, (n - least) // (PENALTY + 1)) + 1))


def _key(docs: DataFrame, text_col: str) -> DataFrame:
    return docs.select("doc_id", F.xxhash64(F.coalesce(F.col(text_col), F.lit(""))).alias("text_key"), F.col(text_col).alias("text"))


def find_overlaps(docs: DataFrame, benchmark: DataFrame, text_col: str = "text", item_col: str = "item_id", least_share: float = LEAST_SHARE) -> DataFrame:
    """A row for each (document, item) that share a verified stretch: its offset, length, agreeing words, score."""
    spark = docs.sparkSession
    items = stage(benchmark.select(F.col(item_col).alias("item_id"), words(F.col("text")).alias("w")).where(F.size("w") > 0).distinct(), "bench-items", narrow=True)
    short = sorted(r[0] for r in items.where(F.size("w") < SPAN).select(F.size("w")).distinct().collect())  # fewer than SPAN numbers
    runs = {n: run_length(n, least_share) for n in short}
    masks = [*MASKS, *(tuple(range(r)) for r in sorted(set(runs.values())))]
    whole = lambda m: items.where(F.size("w") >= SPAN) if m < len(MASKS) else items.where(F.size("w").isin([n for n in short if runs[n] == len(masks[m])]))
    hashed = None
    for m, mask in enumerate(masks):
        one = whole(m).select("item_id", F.posexplode(seeds(F.col("w"), mask)).alias("item_at", "seed")).select(F.xxhash64("seed", F.lit(m)).alias("seed"), "item_id", "item_at")
        hashed = one if hashed is None else hashed.unionAll(one)
    hashed = stage(hashed.distinct(), "bench-seeds", narrow=True)
    small = small_enough(hashed, BROADCAST_ROWS)
    texts = _key(docs, text_col)
    # One list of all masks' seeds for each text, so that the text is read and cut into words once.  Each list is
    # computed from a column of its own, not from the expression that makes it.
    parsed = texts.select("doc_id", "text_key", words(F.col("text")).alias("w"))
    held = F.array(F.struct(known_words(F.col("w"), word_bits(items)).alias("k")))
    lists = F.flatten(F.transform(held, lambda z: F.concat(*[placed_seeds(z.k, mask, m) for m, mask in enumerate(masks)])))
    each = parsed.select("doc_id", "text_key", F.explode(lists).alias("s")).select("doc_id", "text_key", F.col("s.at").alias("doc_at"), "s.seed")
    hits = each.join(F.broadcast(hashed) if small else hashed, "seed").select("doc_id", "text_key", "item_id", (F.col("doc_at") - F.col("item_at")).alias("offset"))
    hits = stage(hits.distinct(), "bench-hits", narrow=True)
    alignments = hits.groupBy("doc_id", "text_key", "item_id").agg(F.collect_set("offset").alias("offsets"))
    near = F.broadcast(alignments) if small_enough(alignments, BROADCAST_ROWS // 5) else alignments
    same = (F.col("d.doc_id").eqNullSafe(F.col("a.doc_id"))) & (F.col("d.text_key") == F.col("a.text_key"))
    pairs = texts.alias("d").join(near.alias("a"), same).select(F.col("d.doc_id").alias("doc_id"), "d.text_key", "d.text", "a.item_id", "a.offsets")
    pairs = pairs.join(F.broadcast(items) if small else items, "item_id")
    # Both word lists stand in one struct that a lambda sees, so they are made once for a pair; the scores are
    # written before they are filtered, so that the filter does not make them again.
    lists = F.array(F.struct(words(F.col("text")).alias("d"), F.col("w").alias("i")))
    best = F.transform(lists, lambda z: F.array_max(F.transform("offsets", lambda o: _aligned(z, o))))[0]
    scored = stage(pairs.select("doc_id", "item_id", best.alias("best"), F.size("w").cast("long").alias("item_words")), "bench-scored")
    need = F.least(F.lit(float(ENOUGH)), least_share * F.col("item_words"))
    found = scored.where(F.col("best.score") >= need).select("doc_id", "item_id", *[F.col(f"best.{c}").cast("long").alias(c) for c in ("score", "start", "length", "agree")], "item_words")
    return found.groupBy("doc_id", "item_id").agg(F.max(F.struct("score", "start", "length", "agree", "item_words")).alias("b")).select("doc_id", "item_id", "b.*")


def _aligned(z: Column, offset: Column) -> Column:
    """Best stretch of one alignment: score, start (word of the document), length, agreeing words."""
    lo, hi = F.greatest(F.lit(0), -offset), F.least(F.size(z.i), F.size(z.d) - offset)
    start = F.struct(*[F.lit(0).alias(c) for c in ("now", "from", "same", "score", "start", "length", "agree")])

    def step(s: Column, k: Column) -> Column:
        equal = F.get(z.i, k) == F.get(z.d, k + offset)
        gain = F.when(equal, 1).otherwise(-PENALTY)
        fresh = s.now <= 0
        now = F.when(fresh, gain).otherwise(s.now + gain)
        begin = F.when(fresh, k).otherwise(s["from"])
        same = F.when(fresh, 0).otherwise(s.same) + F.when(equal, 1).otherwise(0)
        better = now > s.score
        return F.struct(
            now.alias("now"), begin.alias("from"), same.alias("same"), F.greatest(now, s.score).alias("score"),
            F.when(better, begin + offset).otherwise(s.start).alias("start"), F.when(better, k - begin + 1).otherwise(s.length).alias("length"), F.when(better, same).otherwise(s.agree).alias("agree"),
        )

    steps = F.when(hi > lo, F.sequence(lo, hi - 1)).otherwise(F.lit([]).cast("array<int>"))
    return F.aggregate(steps, start, step, lambda s: F.struct(s.score.alias("score"), s.start.alias("start"), s.length.alias("length"), s.agree.alias("agree")))


def decontaminate(docs: DataFrame, benchmark: DataFrame, text_col: str = "text") -> DataFrame:
    """``docs`` without the documents that hold a benchmark passage."""
    found = stage(find_overlaps(docs, benchmark, text_col).select(F.col("doc_id").alias("_found")).distinct(), "bench-found", narrow=True)
    near = F.broadcast(found) if small_enough(found, BROADCAST_ROWS) else found
    return docs.alias("d").join(near.alias("f"), F.col("d.doc_id").eqNullSafe(F.col("f._found")), "left_anti")


def op7_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_overlaps(spark.read.parquet(f"{sf_dir}/documents.parquet"), spark.read.parquet(f"{sf_dir}/benchmark.parquet"))
