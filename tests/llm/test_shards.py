"""Sharding against brute force on whole tables, and on empty and odd ones."""

import zlib

from graphchunk.llm import sharding

SF = "/root/testdata/sf0.001"


def test_sizes_checksums_and_slots_equal_brute_force(spark):
    texts = {r["doc_id"]: (r["text"] or "").encode() for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}
    rows = sharding.op10_feistel_sharding(spark, SF).collect()
    assert len(rows) == len(texts)
    slots: dict = {}
    for r in rows:
        t = texts[r["doc_id"]]
        assert (r["size"], r["text_crc32"], r["law"], r["grown_shard"]) == (len(t) + 8, zlib.crc32(t), "rows", None)
        slots.setdefault(r["shard"], []).append(r["slot"])
    assert set(slots) <= set(range(24)) and max(map(len, slots.values())) - min(map(len, slots.values())) <= 1
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())


def test_odd_and_empty_tables(spark):
    rows = [(None, None, "x"), (1, "", "y"), (1, "", "y"), (2, "ü" * 50_000, "z")]
    d = spark.createDataFrame(rows, "doc_id long, text string, shard string")
    out = sharding.shard_rows(d, 3).collect()
    assert len(out) == 4 and sorted(r["size"] for r in out) == [8, 8, 8, 100_008]
    assert sharding.shard_rows(d.limit(0), 3).count() == 0
