"""Rows from which models are fitted: labelled rows outside the held-out fifth, in a bounded number."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from cellgraph.runtime.staging import small_enough, stage


def held_out(doc_id: Column | str = "doc_id") -> Column:
    """crc32 of the id as text is a multiple of five; a null id is held out."""
    c = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.coalesce(F.crc32(F.encode(c.cast("string"), "UTF-8")) % 5 == 0, F.lit(True))


#: Rows of a sample in all, and characters of a text that may be in one: a sample is collected, so it is bounded.
SAMPLE_ROWS, SAMPLE_CHARS = 20_000, 200_000
#: Counts of at most so many labels are broadcast.
BROADCAST_LABELS = 100_000


def about(df: DataFrame, label: str, most: int, seed: int, by: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """About ``most`` rows of each label (all, if fewer), chosen by a hash of ``by``, so a retry chooses the same.

    Labels are counted first; their counts, one short row a label, go to the rows, so the rows stay where they are
    whatever share of them one label has.  Beyond BROADCAST_LABELS labels the choice is made on keys alone.
    """
    counts = stage(df.groupBy(label).count().withColumnRenamed(label, "_label"), "label-counts", narrow=True)
    share = F.least(F.lit(1.0), F.lit(float(most)) / F.col("count"))
    key = F.xxhash64(*by, F.lit(seed))
    pick = F.pmod(key, F.lit(1_000_000)) < share * 1_000_000
    if small_enough(counts, BROADCAST_LABELS):
        return df.join(F.broadcast(counts), F.col(label).eqNullSafe(F.col("_label"))).where(pick).drop("_label", "count")
    keys = df.select(F.col(label).alias("_own"), key.alias("_key")).join(counts, F.col("_own").eqNullSafe(F.col("_label")))
    chosen = stage(keys.where(F.pmod("_key", F.lit(1_000_000)) < share * 1_000_000).select("_own", "_key").distinct(), "label-chosen", narrow=True)
    return df.withColumn("_key2", key).join(chosen, (F.col("_key2") == F.col("_key")) & F.col(label).eqNullSafe(F.col("_own")), "left_semi").drop("_key2")


def collected(rows: DataFrame) -> list:
    """Distinct rows of a sample, SAMPLE_ROWS at most (the first by a hash), whatever labels and repeated ids there are."""
    return rows.distinct().orderBy(F.xxhash64(*rows.columns), *rows.columns).limit(SAMPLE_ROWS).collect()
