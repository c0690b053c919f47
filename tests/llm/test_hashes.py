"""Crafted and odd inputs of everything that hashes words, and odd inputs of the repeated spans."""

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import functions as F

from graphchunk.llm import cotraining, quality_rules, substring_dedup, wordbytes

DIGEST = "doc_id long, n_words long, n_removed long, kept_sha256 string"


def doubling(n):
    """Two words of 2**n letters whose sums of powers modulo 2**64 agree."""
    a = "a"
    for _ in range(n):
        a += a.translate(str.maketrans("ab", "ba"))
    return a, a.translate(str.maketrans("ab", "ba"))


def kept(spark, rows, window=20):
    d = spark.createDataFrame(rows, "doc_id long, text string")
    return substring_dedup.with_spans(d, substring_dedup.repeated_spans(d, window), substring_dedup.digests, DIGEST, F.col("doc_id")).collect()


def test_words_whose_power_sums_agree_are_different(spark):
    a, b = doubling(11)
    rest = [f"r{i}" for i in range(30)]
    texts = [" ".join([*rest[:15], x, *rest[15:]]) for x in (a, b)]
    got = {r["doc_id"]: r["n_removed"] for r in kept(spark, list(enumerate(texts)))}
    assert got == {0: 0, 1: 0}
    c = quality_rules.counts(pa.array([f"{a}\n{b}", f"{a}\n{a}"]))
    assert c["n_dup_lines"].tolist() == [0, 1]
    assert len(np.unique(cotraining.content_of(pa.array([f"{a} {b}"]))[1])) == 2


def test_runs_of_words_that_alternate_are_different():
    x, y = (wordbytes.Words(pa.array([" ".join(w)])).key for w in doubling(11))
    assert not set(wordbytes.run_hashes(x, 64).tolist()) ^ set(wordbytes.run_hashes(x, 64).tolist())
    assert len(np.unique(np.append(wordbytes.run_hashes(x, 2048), wordbytes.run_hashes(y, 2048)))) == 2
    for width in (1, 2, 3, 6, 20):
        keys = np.arange(50, dtype=np.uint64)
        h = wordbytes.run_hashes(keys, width)
        assert len(h) == 51 - width and len(np.unique(h)) == len(h)


def test_equal_hashes_do_not_remove_what_differs(spark, monkeypatch):
    """All words share one key: every window looks alike until its words are read."""
    monkeypatch.setattr(wordbytes.xxhash, "xxh64_intdigest", lambda *_: 7)
    same = [f"s{i}" for i in range(30)]
    p = substring_dedup.pieces_of(wordbytes.Words(pa.array([" ".join(same), " ".join(same[::-1])])), 20, 6)
    assert len(set(p["a"].tolist())) == 1
    wanted = spark.createDataFrame([(i, "x") for i in range(2)], "doc_id long, text string")
    docs = wanted.select("doc_id", F.when(F.col("doc_id") == 0, " ".join(same)).otherwise(" ".join(same[::-1])).alias("text"))
    asked = substring_dedup.keyed(docs).select("doc", "th", F.lit(0).cast("long").alias("pos"), F.lit(11).alias("n"), F.lit(False).alias("whole"))
    out = substring_dedup.looked_up(docs, asked, 20)
    assert out.count() == 22 and out.select("d0", "d1").distinct().count() == 22


def test_repeats_with_ties_nulls_and_repeated_rows(spark):
    passage = " ".join(f"p{i}" for i in range(40))
    rows = [(None, passage), (3, passage + " x"), (3, "y " + passage), (9, passage), (9, passage), (10, None), (11, "")]
    got = sorted(((r["doc_id"], r["n_words"], r["n_removed"]) for r in kept(spark, rows)), key=str)
    assert [x for x in got if x[0] is None] == [(None, 40, 0)]
    assert [x for x in got if x[0] == 3] == [(3, 41, 40), (3, 41, 40)] and [x for x in got if x[0] == 9] == [(9, 40, 40), (9, 40, 40)]
    assert [x for x in got if x[0] in (10, 11)] == [(10, 0, 0), (11, 0, 0)]


def test_a_passage_in_most_documents_and_a_very_long_text(spark):
    passage = " ".join(f"p{i}" for i in range(60))
    long = " ".join(f"l{i}" for i in range(60_000))
    rows = [(i, f"a{i} b{i} {passage} c{i}") for i in range(700)] + [(1000, long), (1001, long)]
    got = {r["doc_id"]: r for r in kept(spark, rows)}
    assert got[0]["n_removed"] == 0 and all(got[i]["n_removed"] == 60 for i in range(1, 700))
    assert got[1000]["n_removed"] == 0 and got[1001]["n_removed"] == 60_000 and got[1001]["kept_sha256"] == hashlib.sha256(b"").hexdigest()


def test_kept_text_keeps_leading_and_trailing_space():
    assert substring_dedup.kept_text(" \na b  c d ", [{"start": 1, "stop": 3}]) == " \na d "


def test_digests_cut_from_one_text_equal_those_of_the_words():
    for words in ([], [b"a"], [b"a", b"bb", "\u00e9\u00e8".encode(), b"a", b"c"]):
        runs = substring_dedup.Runs(words)
        for width in (1, 2, 4, 9):
            want = [hashlib.blake2b(b" ".join(words[p : p + width]), digest_size=16).digest() for p in range(8)]
            assert runs.digests(width, range(8)) == want
