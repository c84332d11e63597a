import hashlib

import pytest

from cellgraph.llm import archive

LONG = "x" * 1200
ROWS = [(1, "http://a", LONG), (5, "http://b", LONG), (3, "http://c\r\nWARC-Type: revisit\r\n", LONG), (4, None, "small"), (9, "u", "small"), (6, "u", None), (7, "u", ""), (None, "n", LONG + "y"), (8, "é", "é" * 600), (2, "é", "é" * 600), (11, "t", LONG + "z"), (11, "t", LONG + "z"), (None, None, None)]


def pages(spark):
    return spark.createDataFrame([(*r, i) for i, r in enumerate(ROWS)], "page_id long, url string, html string, record_no int")


def test_records_and_index(spark, tmp_path):
    archive.write_archive(pages(spark), str(tmp_path / "a"))
    got = sorted(((r.page_id, r.payload_bytes, r.payload_digest, r.record_type, r.refers_to) for r in archive.read_index(spark, str(tmp_path / "a")).collect()), key=str)
    want, best = [], {}
    for i, (p, _, h) in enumerate(ROWS):
        b = (h or "").encode()
        best[b] = max(best.get(b, ((-1, -1), None)), ((-1 if p is None else p, i), p), key=lambda e: e[0])
    twins = 0
    for i, (p, _, h) in enumerate(ROWS):
        b = (h or "").encode()
        (_, last), top = best[b]
        again = len(b) >= 1000 and (p != top or (p == 11 and twins))
        twins += p == 11
        want.append((p, len(b), hashlib.sha1(b).hexdigest(), "revisit" if again else "response", top if again else None))
    assert got == sorted(want, key=str)
    stored = spark.read.parquet(str(tmp_path / "a/payloads")).collect()
    assert len(stored) == len({(h or "").encode() for _, _, h in ROWS})
    for r in archive.read_records(spark, str(tmp_path / "a")).collect():
        assert bytes(r.record) == bytes(r.header) + b"\r\n" + bytes(r.payload) + b"\r\n\r\n"
        assert f"Content-Length: {len(r.payload)}\r\n".encode() in bytes(r.header)


def test_damage_is_noticed(spark, tmp_path):
    from pyspark.sql import functions as F

    path = str(tmp_path / "b")
    archive.write_archive(pages(spark), path)
    damaged = spark.read.parquet(f"{path}/payloads").withColumn("payload", F.encode(F.lit("other"), "UTF-8"))
    damaged.write.parquet(f"{path}2/payloads")
    spark.read.parquet(f"{path}/headers").write.parquet(f"{path}2/headers")
    with pytest.raises(Exception, match="match"):
        archive.read_index(spark, f"{path}2").collect()


def test_empty(spark, tmp_path):
    archive.write_archive(pages(spark).limit(0), str(tmp_path / "c"))
    assert archive.read_index(spark, str(tmp_path / "c")).count() == 0
