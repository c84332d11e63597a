"""N-gram Jaccard join: MinHash bands propose, full n-gram sets decide.

1. Each text becomes its set of word n-grams, a fingerprint of the set, and band hashes.  Texts of one
   fingerprint are one unit with a number of copies: copies never meet each other again.
2. Units that share a band hash form a bucket.  Of buckets with the same members one stays.
3. The n-gram sets of units in buckets are made once from one text each and travel to their buckets.  A bucket
   of more than ``BLOCK`` units, or more than ``BLOCK_GRAMS`` n-grams, is cut into blocks, and pairs of blocks are
   tasks of their own, so the memory of a task follows from neither the copies nor the lengths of the texts.
4. In a task the Jaccard similarity of every pair is computed from the sets.  A pair that meets in several
   buckets counts in that of its first common band only.  A task returns for each unit how many documents it is
   linked to, and a spanning forest of the links, not the links.
5. Links are summed; the forests are joined to components by alternating star contraction.

Bands and rows follow from the target recall: 6 rows and as many bands as make 0.9995 at the threshold.

Defined results: a null text or one without words has no n-grams, no links, and is a class of its own; texts of
fewer words than n are one n-gram; class_id is the smallest doc_id of the class (null if it has none); repeated
rows are copies of each other; texts are read whole whatever their length; an empty table gives an empty result;
further columns are ignored by ``classes`` and kept by ``keep_one``, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from cellgraph.llm.arrow import bounded_batches
from cellgraph.llm.ngrams import band_hashes, bands_for, gram_set, mix, normalised
from cellgraph.runtime.staging import in_files, small_enough, stage

N, THRESHOLD, RECALL, ROWS = 5, 0.8, 0.9995, 6
BLOCK = 256
#: n-grams of a block, about: blocks of long texts hold fewer of them.
BLOCK_GRAMS = 2_000_000
#: Links of one node beyond which they are dealt in slices.
HUB_LINKS = 256
#: A table of at most so many narrow rows may be broadcast.
BROADCAST_ROWS = 500_000


def text_key(text_col: str) -> Column:
    """128 bits of a text; equal for equal texts, null standing for an empty one."""
    return F.unhex(F.md5(F.coalesce(F.col(text_col), F.lit("")))).alias("text_key")


def _features(docs: DataFrame, text_col: str, n: int, bands: int) -> DataFrame:
    """doc_id, text_key, unit (fingerprint of the n-gram set; null without n-grams), bands, n_grams."""
    import numpy as np
    import pyarrow as pa

    rows = docs.select("doc_id", text_key(text_col), normalised(F.col(text_col)).alias("words"))
    kind = rows.schema["doc_id"].dataType.simpleString()

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                units, hashes, sizes = [], [], []
                for words in part.column(2).to_pylist():
                    g = gram_set(words, n)
                    sizes.append(len(g))
                    if len(g):
                        sums = np.array([np.bitwise_xor.reduce(g), np.add.reduce(mix(g + np.uint64(len(g))))], np.uint64)
                        units.append(sums.tobytes())
                        hashes.append(band_hashes(g, bands, ROWS).view(np.int64))
                    else:
                        units.append(None)
                        hashes.append(None)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array(units, pa.binary()), pa.array(hashes, pa.list_(pa.int64())), pa.array(sizes, pa.int64())], ["doc_id", "text_key", "unit", "bands", "n_grams"])

    return rows.mapInArrow(run, f"doc_id {kind}, text_key binary, unit binary, bands array<bigint>, n_grams bigint")


def _sets(docs: DataFrame, text_col: str, units: DataFrame, n: int) -> DataFrame:
    """unit and its n-gram set (bytes of sorted 64-bit hashes), from one text for each unit."""
    import pyarrow as pa

    keys = units.select("unit", F.col("rep").alias("text_key"))
    texts = docs.select(text_key(text_col), F.col(text_col).alias("text"))
    near = F.broadcast(keys) if small_enough(keys, BROADCAST_ROWS) else keys
    one = texts.join(near, "text_key").groupBy("unit").agg(F.first("text").alias("text"))

    def run(batches):
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                part = batch.slice(i, 512)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array([gram_set(w, n).tobytes() for w in part.column(1).to_pylist()], pa.binary())], ["unit", "grams"])

    return one.select("unit", normalised(F.col("text")).alias("words")).mapInArrow(run, "unit binary, grams binary")


def _verify(threshold: float):
    """Task over the rows of one pair of blocks: links of each unit, and its root in the task's forest."""
    import numpy as np
    import pandas as pd

    def run(key: tuple, rows: pd.DataFrame) -> pd.DataFrame:
        lo, hi = int(key[2]), int(key[3])
        sets = [np.frombuffer(g, np.uint64) for g in rows["grams"]]
        side, copies = rows["block"].to_numpy(), rows["copies"].to_numpy()
        size = np.array([len(s) for s in sets])
        flat = np.concatenate(sets)
        owner = np.repeat(np.arange(len(sets)), size)
        values, place = np.unique(flat, return_inverse=True)
        shared = np.bincount(place) > 1
        column = np.cumsum(shared) - 1
        keep = shared[place]
        owner, place = owner[keep], column[place[keep]]
        order = np.argsort(place, kind="stable")
        owner, place = owner[order], place[order]
        common = np.zeros((len(sets), len(sets)), np.float32)
        width = 4096
        for start in range(0, int(shared.sum()), width):
            a, b = np.searchsorted(place, [start, start + width])
            m = np.zeros((len(sets), width), np.float32)
            m[owner[a:b], place[a:b] - start] = 1
            common += m @ m.T
        linked = common >= threshold * (size[:, None] + size[None, :] - common) - 1e-6
        first = np.array(rows["earlier"].tolist(), np.int64).reshape(len(sets), -1)
        for j in range(first.shape[1]):
            linked &= first[:, None, j] != first[None, :, j]
        np.fill_diagonal(linked, False)
        if lo != hi:
            linked &= side[:, None] != side[None, :]
        links = linked @ copies
        root = np.arange(len(sets))
        for _ in range(len(sets)):  # smallest neighbour, again and again, with path halving
            best = np.where(linked, root[None, :], len(sets)).min(axis=1)
            new = np.minimum(root, best)
            new = new[new]
            if (new == root).all():
                break
            root = new
        at = np.flatnonzero(links)
        units = rows["unit"].tolist()
        return pd.DataFrame({"unit": [units[i] for i in at], "links": links[at].astype("int64"), "root": [units[root[i]] for i in at]})

    return run


def _with_least(rows: DataFrame, key: str, value: str) -> DataFrame:
    """``rows`` with m, the least value of their key.  A key of more than HUB_LINKS rows (the centre of a star) is dealt in slices of about so many."""
    least = stage(rows.groupBy(key).agg(F.min(value).alias("m"), F.count("*").alias("n")), "star-least", narrow=True)
    slices = F.ceil(F.col("n") / HUB_LINKS).cast("int")
    hubs = least.where(F.col("n") > HUB_LINKS).select(key, slices.alias("slices"))
    if hubs.isEmpty():
        return rows.join(least.drop("n"), key)
    near = F.broadcast(hubs) if small_enough(hubs, BROADCAST_ROWS) else hubs
    cut = rows.join(near, key, "left").withColumn("slice", F.pmod(F.xxhash64(value), F.coalesce("slices", F.lit(1))).cast("int")).drop("slices")
    copies = least.select(key, "m", F.explode(F.sequence(F.lit(0), slices - 1)).alias("slice"))
    return cut.join(copies, [key, "slice"]).drop("slice")


def components(edges: DataFrame, a: str, b: str) -> DataFrame:
    """(node, root) for every node of the edges; root is the smallest node of its component.

    Alternates the large and the small star until nothing changes: neighbours larger than a node are linked to its
    smallest neighbour, then the smaller ones; a hub's row count never grows, and rows are kept distinct.
    """
    now = stage(edges.select(F.least(a, b).alias("lo"), F.greatest(a, b).alias("hi")).where("lo <> hi").distinct(), "star", narrow=True)
    seen = None
    while True:
        both = now.select(F.col("lo").alias("u"), F.col("hi").alias("v")).unionAll(now.select(F.col("hi").alias("u"), F.col("lo").alias("v")))
        large = _with_least(both, "u", "v").where("v > u").select(F.least("m", "u").alias("lo"), F.col("v").alias("hi")).where("lo <> hi").distinct()
        large = stage(large, "star-large", narrow=True)
        small = _with_least(large, "hi", "lo").select(F.explode(F.array(F.struct(F.col("m").alias("lo"), F.col("hi")), F.struct(F.col("m").alias("lo"), F.col("lo").alias("hi")))).alias("e")).select("e.lo", "e.hi").where("lo <> hi").distinct()
        now = stage(small, "star", narrow=True)
        state = now.agg(F.count("*"), F.sum(F.xxhash64("lo", "hi").cast("decimal(38,0)"))).first()
        if state == seen:
            break
        seen = state
    return now.select(F.col("hi").alias("node"), F.col("lo").alias("root")).unionAll(now.select(F.col("lo").alias("node"), F.col("lo").alias("root")).distinct())


def classes(docs: DataFrame, text_col: str = "text", n: int = N, threshold: float = THRESHOLD, recall: float = RECALL) -> DataFrame:
    """A row for each document: doc_id, text_key, unit, class_unit (null without n-grams), class_id, n_links."""
    bounded_batches(docs.sparkSession)
    bands = bands_for(threshold, recall, ROWS)
    rows = stage(in_files(_features(docs, text_col, n, bands), docs), "ngram-rows")
    units = stage(rows.where("unit IS NOT NULL").groupBy("unit").agg(F.count("*").alias("copies"), F.min("doc_id").alias("least_id"), F.min("text_key").alias("rep"), F.first("bands").alias("bands"), F.first("n_grams").alias("n_grams")), "ngram-units", narrow=True)
    met = units.select("unit", "n_grams", F.posexplode("bands").alias("band", "hash"))
    buckets = met.groupBy("band", "hash").agg(F.count("*").alias("n"), F.sum("n_grams").alias("total"), F.bit_xor(F.xxhash64("unit")).alias("x"), F.bit_xor(F.xxhash64("unit", F.lit(7))).alias("y")).where("n > 1")
    buckets = stage(buckets.groupBy("n", "total", "x", "y").agg(F.min(F.struct("band", "hash")).alias("b")).select("b.band", "b.hash", "n", "total"), "ngram-buckets", narrow=True)
    small = small_enough(buckets, BROADCAST_ROWS)
    members = stage(met.drop("n_grams").join(F.broadcast(buckets) if small else buckets, ["band", "hash"]), "ngram-members", narrow=True)
    candidates = units.join(members.select("unit").distinct(), "unit", "left_semi")
    sets = stage(_sets(docs, text_col, candidates, n), "ngram-sets")
    blocks = F.least("n", F.ceil(F.greatest(F.col("n") / BLOCK, F.col("total") / BLOCK_GRAMS))).cast("int")
    tasks = members.withColumn("block", F.pmod(F.xxhash64("unit", F.lit(3)), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
    tasks = tasks.select("band", "hash", F.least("block", "other").alias("lo"), F.greatest("block", "other").alias("hi"), "block", "unit")
    ready = tasks.join(sets, "unit").join(units.select("unit", "copies", "bands"), "unit")
    ready = ready.select("band", "hash", "lo", "hi", "block", "unit", "copies", F.slice("bands", F.lit(1), F.col("band")).alias("earlier"), "grams")
    found = stage(ready.groupBy("band", "hash", "lo", "hi").applyInPandas(_verify(threshold), "unit binary, links bigint, root binary"), "ngram-links")
    links = found.groupBy("unit").agg(F.sum("links").alias("links"))
    groups = components(found, "unit", "root")
    grouped = units.join(links, "unit", "left").join(groups.withColumnRenamed("node", "unit"), "unit", "left").select("unit", "copies", "least_id", F.coalesce("links", F.lit(0)).alias("links"), F.coalesce("root", "unit").alias("class_unit"))
    names = grouped.groupBy("class_unit").agg(F.min("least_id").alias("class_id"))
    grouped = grouped.join(names, "class_unit").select("unit", "class_unit", "class_id", (F.col("copies") - 1 + F.col("links")).alias("n_links"))
    out = rows.select("doc_id", "text_key", "unit").join(grouped, "unit", "left")
    return out.select("doc_id", "text_key", "unit", "class_unit", F.when(F.col("unit").isNull(), F.col("doc_id")).otherwise(F.col("class_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"))


def keep_one(docs: DataFrame, text_col: str = "text", **kw) -> DataFrame:
    """``docs`` with the smallest doc_id of each class (one row of it); documents without n-grams all stay."""
    found = stage(classes(docs, text_col, **kw), "ngram-classes", narrow=True)
    at = F.struct(F.coalesce("doc_id", F.lit(0)).alias("id"), F.col("doc_id").isNull().alias("none"), "text_key")
    grouped = found.where("unit IS NOT NULL").groupBy("class_unit").agg(F.min(at).alias("at"), F.min(F.when(F.col("doc_id").isNotNull(), at)).alias("named"))
    kept = grouped.select(F.coalesce("named", "at").alias("at"))
    twins = stage(found.where("unit IS NOT NULL").select(at.alias("at")).join(kept, "at", "left_semi").groupBy("at").count().where("count > 1").select("at"), "ngram-twins", narrow=True)
    alone = found.where("unit IS NULL").select(at.alias("at"))
    stay = stage(kept.join(twins, "at", "left_anti").unionAll(alone).distinct(), "ngram-kept", narrow=True)
    key = F.struct(F.coalesce("doc_id", F.lit(0)).alias("id"), F.col("doc_id").isNull().alias("none"), text_key(text_col))
    keyed = docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), key.alias("key"))
    near = F.broadcast(stay) if small_enough(stay, BROADCAST_ROWS) else stay
    out = keyed.join(near, keyed["key"] == near["at"], "left_semi")
    if not twins.isEmpty():
        out = out.unionAll(keyed.join(twins, keyed["key"] == twins["at"], "left_semi").dropDuplicates(["key"]))
    return out.select(*[F.col("doc").getField(c).alias(c) for c in docs.columns])


def op1_ngram_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return classes(spark.read.parquet(f"{sf_dir}/documents.parquet")).select("doc_id", "class_id", "n_links")


OP1_SQL = r"""
WITH RECURSIVE d AS (
  SELECT doc_id, string_split(trim(regexp_replace(lower(text), '[^\p{L}\p{N}]+', ' ', 'g')), ' ') AS w FROM documents
), g AS (
  SELECT DISTINCT doc_id, array_to_string(w[i:i + 4], ' ') AS gram FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) AS i FROM d WHERE w[1] <> '')
), n AS (
  SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id
), p AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM g x JOIN g y ON x.gram = y.gram AND x.doc_id <> y.doc_id GROUP BY 1, 2
), l AS (
  SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE c >= 0.8::DOUBLE * (x.n + y.n - c) - 1e-6
), cc(id, label) USING KEY (id) AS (
  SELECT doc_id, doc_id FROM documents UNION
  SELECT l.b, min(c.label) FROM cc c JOIN l ON l.a = c.id JOIN recurring.cc r ON r.id = l.b WHERE c.label < r.label GROUP BY l.b
)
SELECT cc.id AS doc_id, cc.label AS class_id, (SELECT count(*) FROM l WHERE l.a = cc.id) AS n_links FROM cc
"""
