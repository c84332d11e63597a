import numpy as np
from pyspark.sql import functions as F

from cellgraph.llm import sharding


def check(rows, n, shards=8):
    assert len(rows) == n
    for j in range(shards):
        slots = sorted(r.slot for r in rows if r.shard == j)
        assert slots == list(range(len(slots))) and n // shards <= len(slots) <= -(-n // shards)


def test_exact_sizes_and_slots(spark, monkeypatch):
    monkeypatch.setattr(sharding, "LEAST_GROUPS", 16)
    for n in (0, 1, 7, 1003):
        df = spark.range(n).select(F.when(F.col("id") % 3 == 0, None).otherwise(1).alias("doc_id"), F.lit("same").alias("text"), F.lit(5).alias("shard"), "id")
        rows = sharding.shard_rows(df, group_rows=100).collect()
        check(rows, n)
        assert sorted(r.id for r in rows) == list(range(n)) and rows[0:1] == [] or rows[0].text == "same"


def test_same_again_and_other_seed(spark):
    df = spark.range(500)
    one = {r.id: (r.shard, r.slot) for r in sharding.shard_rows(df).collect()}
    assert one == {r.id: (r.shard, r.slot) for r in sharding.shard_rows(df).collect()}
    assert one != {r.id: (r.shard, r.slot) for r in sharding.shard_rows(df, seed=99).collect()}


def test_spread_is_even(spark):
    rows = sharding.shard_rows(spark.range(4000)).collect()
    counts = np.array([sum(r.shard == j for r in rows if r.id < 1000) for j in range(8)])
    assert ((counts - 125) ** 2 / 125).sum() < 30  # seven degrees of freedom
    early = np.mean([r.slot for r in rows if r.id < 1000])
    assert abs(early - 249.5) < 20


def test_matrix_and_large_draws():
    m = np.array(sharding.communication_matrix([100, 0, 57, 843], 8, 3))
    assert m.sum(axis=1).tolist() == [100, 0, 57, 843] and set(m.sum(axis=0)) == {125}
    rng = np.random.default_rng(1)
    draws = [sharding.draw_hypergeometric(rng, 2 * 10**9, 6 * 10**9, 10_000) for _ in range(400)]
    assert abs(np.mean(draws) - 2500) < 12 and 30 < np.std(draws) < 58


def test_query(spark, sf):
    rows = sharding.op2_shard(spark, sf).collect()
    docs = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    import zlib

    check(rows, len(docs))
    assert all(r.size == len(docs[r.doc_id].encode()) + 1 and r.text_crc32 == zlib.crc32(docs[r.doc_id].encode()) and r.law == "rows" for r in rows)
