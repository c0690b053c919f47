"""Repeated spans among edited copies: against brute force, and how many windows are read for it."""

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from graphchunk.llm import substring_dedup

DIGEST = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def edited_copies():
    """Copies of a passage with one word changed each, some twice in a document, and odd white space."""
    r = np.random.default_rng(5)
    passage = [f"w{i}" for i in r.integers(0, 90, 200)]
    rows = []
    for i in range(30):
        words = list(passage)
        words[7 * i % 200] = f"edit{i}"
        rows.append((40 - i, " \n".join(words) if i % 3 else "\t" + "  ".join(words + words[30:120]) + " "))
    return [*rows, (50, " ".join(passage)), (51, " ".join(passage)), (52, " ".join(passage[60:90] + ["x"] + passage[60:90]))]


def brute_force(rows, window=20):
    first, out = {}, {}
    for doc, text in sorted(rows):
        words = text.split()
        gone = set()
        for p in range(len(words) - window + 1):
            if first.setdefault(tuple(words[p : p + window]), (doc, p)) != (doc, p):
                gone.update(range(p, p + window))
        kept = " ".join(w for p, w in enumerate(words) if p not in gone)
        out[doc] = (len(words), len(gone), hashlib.sha256(kept.encode()).hexdigest())
    return out


def test_edited_copies_are_read_once_per_different_piece(spark, monkeypatch):
    rows, read = edited_copies(), []
    plain = substring_dedup.looked_up

    def looked_up(docs, wanted, window):
        read.append(wanted.agg(F.sum(F.when(F.col("whole"), 1).otherwise(F.col("n")))).first()[0])
        return plain(docs, wanted, window)

    monkeypatch.setattr(substring_dedup, "looked_up", looked_up)
    d = spark.createDataFrame(rows, "doc_id long, text string")
    got = substring_dedup.with_spans(d, substring_dedup.repeated_spans(d), substring_dedup.digests, DIGEST, F.col("doc_id")).collect()
    assert {r["doc_id"]: tuple(r)[1:] for r in got} == brute_force(rows)
    windows = sum(max(0, len(t.split()) - 19) for _, t in rows)
    assert read[0] < windows / 3


def test_ranges_merge_within_a_row_only():
    column = pa.array([[(5, 9), (1, 3), (2, 4)], None, [], [(0, 4)], [(4, 6), (0, 8)]], pa.list_(pa.struct([("start", pa.int64()), ("stop", pa.int64())])))
    pairs = lambda rows: [None if r is None else [(x["start"], x["stop"]) for x in r] for r in rows]
    assert pairs(substring_dedup.merged(column)) == [[(1, 4), (5, 9)], None, [], [(0, 4)], [(0, 8)]]
    assert pairs(substring_dedup.merged(column.slice(3))) == [[(0, 4)], [(0, 8)]]
    assert substring_dedup.merged(column.slice(1, 2)) == [None, []] and substring_dedup.merged(column.slice(0, 0)) == []
