"""Archives, learnt scores, neighbours and estimates: round trips, brute force, held-out accuracy and odd inputs."""

import hashlib
import zlib

import numpy as np
import pytest
import zstandard
from pyspark.sql import functions as F

from graphchunk.llm import cotraining, neighbours, packing, quality_rules, toxicity, warc

SF = "/root/testdata/sf0.01"


def held(i):
    return zlib.crc32(str(i).encode()) % 5 == 0


def test_pages_equal_brute_force(spark):
    rows = {r["page_id"]: r for r in warc.op5_warc_zstd(spark, SF).collect()}
    pages = spark.read.parquet(f"{SF}/pages.parquet").collect()
    last = {}
    for r in pages:
        b = (r["html"] or "").encode()
        if len(b) >= 1000:
            last[b] = max(r["page_id"], last.get(b, r["page_id"]))
    assert len(rows) == len(pages)
    for r in pages:
        b = (r["html"] or "").encode()
        first = last.get(b, r["page_id"])
        want = (len(b), hashlib.sha1(b).hexdigest(), "response" if first == r["page_id"] else "revisit", None if first == r["page_id"] else first)
        got = rows[r["page_id"]]
        assert (got["payload_bytes"], got["payload_digest"], got["record_type"], got["refers_to"]) == want


def test_archives_are_bounded_and_hold_their_dictionary(spark, tmp_path, monkeypatch):
    monkeypatch.setattr(warc, "ROWS", 8)
    monkeypatch.setattr(warc, "ARCHIVE_BYTES", 3000)
    rng = np.random.default_rng(0)
    rows = [(i, f"u{i}%", None if i == 3 else ("same " * 400 if i % 3 == 0 else rng.bytes(900).hex()), "clash") for i in range(60)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string, payload string").repartition(2)
    path = f"file://{tmp_path}/warc"
    warc.write_archives(pages, path, b"dictionary " * 20)
    files = list((tmp_path / "warc").glob("part-*"))
    assert len(files) > 8 and all(f.read_bytes()[:4] == b"]*M\x18" and f.stat().st_size < 3000 + 1200 + 800 for f in files)
    got = {r["page_id"]: r for r in warc.read_archives(spark, path).collect()}
    assert len(got) == 60 and got[0]["record_type"] == "revisit" and got[0]["refers_to"] == 57 and got[7]["url"] == "u7%"
    assert all(bytes(got[i]["payload"]).decode() == rows[i][2] for i in range(60) if i % 3)


def test_faults_name_archive_and_byte():
    good = warc.record(1, "u", b"abc", hashlib.sha1(b"abc").hexdigest(), "response", None)
    pack = zstandard.ZstdCompressor().compress
    broken = [good.replace(b"WARC-Payload-Digest", b"X-Digest"), good.replace(b"urn:page:1", b"urn:page:x"), good.replace(b"Content-Length: 3", b"Content-Length: -3"), good.replace(b"X-Payload-Length: 3", b"X-Payload-Length: z"), good.replace(b"URI: u", b"URI: \xff")]
    for data in [*(pack(good) + pack(b) for b in broken), pack(good) + b"\x28\xb5\x2f\xfd", pack(good) + b"\x28\xb5\x2f\xfd\xff"]:
        with pytest.raises(warc.ArchiveError, match="name, byte"):
            list(warc.records_of("name", data))


def test_no_pages_and_no_vectors(spark, tmp_path):
    pages = spark.createDataFrame([], "page_id long, url string, html string")
    warc.write_archives(pages, f"file://{tmp_path}/none", warc.dictionary(pages))
    assert warc.read_archives(spark, f"file://{tmp_path}/none").count() == 0
    none = spark.createDataFrame([], "vec_id long, embedding array<float>")
    assert neighbours.nearest(none, none).count() == 0


def exact(table, ids, q, k):
    d = np.sqrt(np.square(table - table[q]).sum(1))
    d[q] = np.inf
    return set(ids[np.lexsort((ids, d))[:k]].tolist())


@pytest.mark.parametrize("n,shard", [(2000, 2000), (6000, 3000)])
def test_recall_on_directions_without_structure(n, shard):
    """Shards far larger than what is opened: a share fixed beforehand would miss too many."""
    rng = np.random.default_rng(n)
    x = rng.normal(size=(n, 64))
    x /= np.linalg.norm(x, axis=1, keepdims=True)
    ids, asked = np.arange(n), np.arange(0, n, 50)
    hits, shares = {q: [] for q in asked.tolist()}, []
    for at in range(0, n, shard):
        a, b, d, share = neighbours.search(x[at : at + shard], ids[at : at + shard], x[asked], asked, 10, 64, 8, 0.94, 64, 5)
        shares.append(share)
        for q, v, s in zip(*(np.concatenate(c).tolist() for c in (a, b, d))):
            hits[q].append((s, v))
    found = sum(len(exact(x, ids, q, 10) & {v for _, v in sorted(h)[:10]}) for q, h in hits.items())
    assert found / (10 * len(asked)) >= 0.9 and max(shares) < 0.5


def test_neighbours_with_ties_repeats_and_clashing_columns(spark):
    rows = [(i, [1.0, float(i % 3)], "c") for i in range(30)] + [(40, [1.0, 0.0], "c"), (40, [1.0, 0.0], "c"), (None, [1.0, 1.0], "c")]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<float>, score string")
    got = [(r["rank"], r["vec_id"], r["score"]) for r in neighbours.nearest(d, d.where("vec_id = 0"), k=4).orderBy("rank").collect()]
    assert got == [(1, 3, 0.0), (2, 6, 0.0), (3, 9, 0.0), (4, 12, 0.0)]


def test_toxicity_on_held_out_documents(spark):
    labels = {r["doc_id"]: r["toxic"] for r in spark.read.parquet("/root/testdata/sf0.1/labels.parquet").collect()}
    out = toxicity.op1_toxicity_lexicon(spark, "/root/testdata/sf0.1").where("held_out").collect()
    seen = [(labels[r["doc_id"]], r["predicted"]) for r in out if labels.get(r["doc_id"]) is not None]
    assert all(held(r["doc_id"]) for r in out)
    bad = [p for y, p in seen if y == 1]
    assert len(bad) > 30 and sum(bad) / len(bad) >= 0.8 and sum(p for y, p in seen if y == 0) / len(seen) < 0.02


def test_quality_on_held_out_documents_and_odd_rows(spark):
    sf = "/root/testdata/sf0.1"
    labels = {r["doc_id"]: r["quality"] for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    out = cotraining.op6_cotraining_quality(spark, sf).where("held_out").collect()
    seen = [(labels[r["doc_id"]], r["predicted"]) for r in out if labels.get(r["doc_id"]) is not None]
    assert len(seen) > 300 and np.mean([y == p for y, p in seen]) >= 0.95
    odd = [(None, None, None, None, None, 1), (1, "", "en", "s", 0, 1), (1, "", "en", "s", 0, 1), (2, "w " * 40_000, None, "s", None, 1)]
    d = spark.createDataFrame(odd, "doc_id long, text string, lang string, source string, n_chars long, score int")
    for model in (cotraining.UNKNOWN, cotraining.learn(d, d.limit(0).select("doc_id", F.lit(1).alias("quality")))):
        assert [r["score"] for r in cotraining.scored(d, model, ["doc_id"]).collect()] == [0.5] * 4
    assert cotraining.scored(d.limit(0), cotraining.UNKNOWN, ["doc_id"]).count() == 0


def test_each_view_is_calibrated():
    rng = np.random.default_rng(1)
    x = rng.normal(size=4000)
    y = (rng.random(4000) < 1 / (1 + np.exp(-(0.5 + 2 * x)))).astype(float)
    curve = cotraining._curve(7 * x[:, None], y, np.array([0.0, 1.0]))
    assert abs(curve[0] - 0.5) < 0.2 and abs(7 * curve[1] - 2) < 0.25


def test_least_determinant_beats_a_masked_start(spark):
    """A third of the rows lies far off in a tight cluster; the estimate must come from the others, and equal a local copy of the steps."""
    rng = np.random.default_rng(2)
    good = rng.normal(size=(900, 5)) * [1.0, 0.3, 0.3, 0.3, 0.3] + [5, 2, 1, 1, 1]
    bad = rng.normal(size=(300, 5)) * 0.05 + [9, 6, 5, 5, 5]
    rows = [("g", *map(float, v)) for v in np.concatenate([good, bad])]
    d = spark.createDataFrame(rows, "g string, " + ", ".join(f"{f} double" for f in quality_rules.FEATURES))
    r = quality_rules.mcd(d, floor=(0.01,) * 5).first()
    centre, x = np.array(r["center"]), np.array([v[1:] for v in rows])
    assert np.abs(centre - [5, 2, 1, 1, 1]).max() < 0.3

    def step(c, inverse):
        diff = x - c
        d2 = np.einsum("ij,jk,ik->i", diff, inverse, diff)
        near = x[d2 <= np.sort(d2)[int(np.ceil(0.75 * len(x))) - 1]]
        return quality_rules.estimate(len(near), near.sum(0), near.T @ near, (0.01,) * 5)

    best = np.inf
    for s in range(40):
        c, inverse, _ = quality_rules.estimate(6, *(lambda p: (p.sum(0), p.T @ p))(x[rng.choice(len(x), 6)]), (0.01,) * 5)
        for _ in range(8):
            c, inverse, logdet = step(c, inverse)
        best = min(best, logdet)
    assert r["logdet"] <= best + 0.3


def test_pieces_equal_the_tokenizer(spark):
    from tokenizers import Tokenizer

    plain = Tokenizer.from_file(packing.tokenizer_path())
    texts = [None, "", "Hello, WORLD!! naïve—x", "w " * 5000, "é!! straße. a'b <|endoftext|> Z"]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = {(r["doc_id"], r["piece"]): r for r in packing.packed(d, packing.tokenizer_path()).collect()}
    n = 0
    for i, t in enumerate(texts):
        ids = [*plain.encode(t or "", add_special_tokens=False).ids, 1]
        for k, at in enumerate(range(0, len(ids), 4096)):
            part, n = np.array(ids[at : at + 4096], "<u4"), n + 1
            assert (got[i, k]["start"], got[i, k]["length"], got[i, k]["ids_crc32"]) == (at, len(part), zlib.crc32(part.tobytes()))
    assert n == len(got)
