"""Uniform shuffle into shards of exact sizes by a hypergeometric communication matrix.

1. Rows get a number from their scan and fall into source groups of about ``GROUP_ROWS`` rows.
2. The matrix entry (group, shard) says how many rows of the group go to the shard.  It is drawn as the counts
   of a uniform permutation would fall: group by group, shard by shard, hypergeometric in what is left.
3. Inside each group the rows are permuted and dealt out by the cumulated entries (local permutation).
4. Inside each shard they are permuted again: a random key sends a row to a slice of the shard, the slices'
   counts give where each starts, and the order inside a slice gives the slot.

The law held is ``rows``: shard counts differ by one at most.  No task sees more than about a group or a slice of
rows, whatever the keys hold; only the columns given travel.  Random keys are hashes of the row number and the
seed, so a retried task makes the same rows.

Defined results: an empty table gives an empty result; nulls, repeated rows and any columns are carried as they
are, long texts too (columns named shard or slot are replaced).
"""

from __future__ import annotations

import json
import math

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from cellgraph.runtime.staging import stage

GROUP_ROWS = 500_000
#: At least so many groups and slices, so that small tables use all tasks.
LEAST_GROUPS = 64


def draw_hypergeometric(rng: np.random.Generator, good: int, bad: int, n: int) -> int:
    """How many of ``n`` rows, drawn without return, are among ``good`` of ``good + bad``.

    The library's sampler ends at 10**9 rows; beyond it the distribution is inverted outwards from its mode by
    the ratios of neighbouring probabilities, with as many steps as standard deviations ask for.
    """
    if n == 0 or good == 0:
        return 0
    if bad == 0:
        return n
    if good + bad < 10**9:
        return int(rng.hypergeometric(good, bad, n))
    low, high = max(0, n - bad), min(n, good)
    mode = min(high, max(low, (n + 1) * (good + 1) // (good + bad + 2)))
    lg = lambda a, b: math.lgamma(a + 1) - math.lgamma(b + 1) - math.lgamma(a - b + 1)
    p = math.exp(lg(good, mode) + lg(bad, n - mode) - lg(good + bad, n))
    u, left, right, pl, pr = rng.random() - p, mode, mode, p, p
    while u > 0 and (left > low or right < high):
        if right < high:
            pr *= (good - right) * (n - right) / ((right + 1) * (bad - n + right + 1))
            right += 1
            u -= pr
            if u <= 0:
                return right
        if left > low:
            pl *= left * (bad - n + left) / ((good - left + 1) * (n - left + 1))
            left -= 1
            u -= pl
            if u <= 0:
                return left
        if pl < 1e-300 and pr < 1e-300:
            break
    return mode


def communication_matrix(group_rows: list[int], shards: int, seed: int) -> list[list[int]]:
    """Rows for each (group, shard); row sums are the group sizes, column sums differ by one at most."""
    rng, total = np.random.default_rng(seed), sum(group_rows)
    room = [total // shards + (j < total % shards) for j in range(shards)]
    matrix = []
    for n in group_rows:
        row, left, rest = [], n, sum(room)
        for j in range(shards):
            rest -= room[j]
            row.append(draw_hypergeometric(rng, room[j], rest, left))
            left -= row[-1]
        room = [a - b for a, b in zip(room, row, strict=True)]
        matrix.append(row)
    return matrix


def shard_rows(df: DataFrame, shards: int = 8, seed: int = 17, group_rows: int = GROUP_ROWS) -> DataFrame:
    """All rows and columns of ``df`` with shard (0 to shards - 1) and slot (gapless from 0 in each shard)."""
    spark, names = df.sparkSession, [c for c in df.columns if c.lower() not in ("shard", "slot")]
    rows = stage(df.select(F.monotonically_increasing_id().alias("_n"), F.struct(*[F.col(f"`{c}`") for c in names]).alias("_row")), "shard-rows")
    total = rows.count()
    groups = max(LEAST_GROUPS, math.ceil(total / group_rows))
    rows = rows.withColumn("_g", F.pmod(F.xxhash64("_n", F.lit(seed)), F.lit(groups)).cast("int"))
    # As many counts as groups, each over about group_rows rows: 8 bytes for every half million rows.
    sizes = dict(rows.groupBy("_g").count().collect())
    matrix = communication_matrix([sizes.get(g, 0) for g in range(groups)], shards, seed)
    entries = json.dumps([np.cumsum(row).tolist() for row in matrix])
    deal = spark.range(1).select(F.posexplode(F.from_json(F.lit(entries), "array<array<long>>")).alias("_g", "_upto"))
    local = Window.partitionBy("_g").orderBy(F.xxhash64("_n", F.lit(seed + 1)), "_n")
    dealt = rows.withColumn("_at", F.row_number().over(local)).join(deal, "_g")
    dealt = dealt.withColumn("shard", F.size(F.filter("_upto", lambda x: x < F.col("_at"))).cast("int"))
    slices = max(LEAST_GROUPS // shards, math.ceil(total / shards / group_rows))
    key = F.xxhash64("_n", F.lit(seed + 2))
    dealt = stage(dealt.select("_row", "_n", "shard", F.pmod(key, F.lit(slices)).cast("int").alias("_s")), "shard-dealt")
    starts = dealt.groupBy("shard", "_s").count().withColumn("_from", F.coalesce(F.sum("count").over(Window.partitionBy("shard").orderBy("_s").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    again = Window.partitionBy("shard", "_s").orderBy(F.xxhash64("_n", F.lit(seed + 3)), "_n")
    placed = dealt.withColumn("_at", F.row_number().over(again)).join(starts.drop("count"), ["shard", "_s"])
    return placed.select(*[F.col("_row")[c].alias(c) for c in names], "shard", (F.col("_from") + F.col("_at") - 1).cast("long").alias("slot"))


def write_shards(df: DataFrame, path: str, **kw) -> None:
    """One folder a shard, rows in slot order inside each file."""
    out = shard_rows(df, **kw)
    out.repartitionByRange("shard", "slot").sortWithinPartitions("shard", "slot").write.partitionBy("shard").parquet(path)


def op2_shard(spark: SparkSession, sf_dir: str) -> DataFrame:
    text = F.col("text")
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select(
        "doc_id", (F.coalesce(F.octet_length(text), F.lit(0)) + 1).cast("long").alias("size"), F.crc32(F.encode(F.coalesce(text, F.lit("")), "UTF-8")).alias("text_crc32"),
    )
    return shard_rows(docs).select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
