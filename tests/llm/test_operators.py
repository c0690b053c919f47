"""Operators of subpackage llm against brute force, round trips and odd inputs."""

import hashlib
import re
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from graphchunk.llm import mixing, near_dups, neighbours, packing, quality_rules, sharding, substring_dedup, toxicity, warc

WORD = re.compile(r"[^\x20\x09-\x0D]+")
DOCS = "doc_id long, text string, lang string, source string, n_chars long, n_words string"


def words_of(t):
    return WORD.findall(t or "")


@pytest.fixture(scope="module")
def docs(spark):
    rng = np.random.default_rng(4)
    vocabulary = [f"w{i}é" if i % 7 == 0 else f"w{i}" for i in range(400)]
    base = [" ".join(rng.choice(vocabulary, rng.integers(1, 160))) for _ in range(60)]
    passage = " ".join(rng.choice(vocabulary, 55))
    texts = [None, "", " \n\t", "a", "a a a", "w " * 3000] + base + base[:8] + [b + " " + passage + "\n" + c for b, c in zip(base[10:16], base[20:26])]
    texts += [re.sub(r"w1\b", "w2", base[30]), base[30] + " end"]
    rows = [(i, t, ["en", None, "de"][i % 3], [None, "s1", "s2", "s0"][i % 4] if i % 2 else "s0", None if t is None else len(t), "clash") for i, t in enumerate(texts)]
    rows += [(5, "tie", "en", "s1", 3, "x"), (5, "tie", "en", "s1", 3, "x"), (None, "lost id", None, None, 7, "x")]
    return spark.createDataFrame(rows, DOCS).repartition(3).cache()


def test_base_counts_equal_brute_force(docs):
    for r in quality_rules.with_counts(docs.drop("n_words"), ["doc_id", "text"]).collect():
        t = r["text"] or ""
        w = words_of(t)
        runs = Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        covered = {i + k for i in range(len(w) - 2) if runs[tuple(w[i : i + 3])] > 1 for k in range(3)}
        lines = [x for x in t.split("\n") if words_of(x)]
        want = (len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", t)), len(lines) - len(set(lines)), len(covered))
        assert tuple(r[c] for c in quality_rules.COUNTS) == want


def test_outliers_go_and_ordinary_texts_stay(spark):
    rows = [(i, f"{'word stone river ' * 0}" + " ".join(f"t{i}x{k}" for k in range(80 + i % 40)), "en", "s") for i in range(200)]
    rows += [(1000 + i, " ".join(("#$%" if k % 2 else f"t{i}y{k}") for k in range(90)), "en", "s") for i in range(5)]
    d = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    kept = {r["doc_id"] for r in quality_rules.quality_stage(spark, d, None).collect()}
    assert kept == set(range(200))


def test_repeated_windows_equal_brute_force(docs):
    sample = docs.where("doc_id is not null and (doc_id <> 5 or text <> 'tie')")
    rows = sorted((r["doc_id"], r["text"]) for r in sample.where("text is not null").collect())
    got = {r["doc_id"]: r for r in substring_dedup.with_spans(sample, substring_dedup.repeated_spans(sample), substring_dedup.digests, "doc_id long, n_words long, n_removed long, kept_sha256 string", F.col("doc_id")).collect()}
    seen = set()
    for doc_id, text in rows:
        w = text.encode().split()
        gone = [False] * len(w)
        for i in range(len(w) - 19):
            k = tuple(w[i : i + 20])
            if k in seen:
                gone[i : i + 20] = [True] * 20
            seen.add(k)
        kept = b" ".join(x for x, g in zip(w, gone) if not g)
        assert (got[doc_id]["n_words"], got[doc_id]["n_removed"], got[doc_id]["kept_sha256"]) == (len(w), sum(gone), hashlib.sha256(kept).hexdigest())


def test_dedup_keeps_columns_and_unmarked_texts(spark, docs):
    out = substring_dedup.dedup_stage(spark, docs, None)
    assert out.columns == docs.columns and out.count() == docs.count()


def test_components_equal_brute_force(docs):
    rows = docs.where("doc_id is not null").collect()
    fp = {}
    for r in rows:
        fp[r["doc_id"], r["text"]] = near_dups.majority(near_dups.shingle_hashes((r["text"] or "").encode(), 4))
    keys = list(fp)
    root = {k: k for k in keys}

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for a in keys:
        for b in keys:
            if (fp[a] ^ fp[b]).bit_count() <= 4:
                root[find(a)] = find(b)
    least = {}
    for k in keys:
        least[find(k)] = min(least.get(find(k), k[0]), k[0])
    for r in near_dups.near_duplicates(docs.where("doc_id is not null")).select("doc_id", "component_id", "fp").collect():
        assert any(k[0] == r["doc_id"] and np.int64(np.uint64(fp[k])) == r["fp"] and least[find(k)] == r["component_id"] for k in keys)


@pytest.mark.parametrize("n", [0, 1, 2, 300])
def test_tree_links_equal_all_pairs(n):
    rng = np.random.default_rng(n)
    centre = rng.integers(0, 2**63, 5, dtype=np.uint64)
    fps = np.unique(np.array([centre[i % 5] ^ np.uint64(1 << int(rng.integers(64))) ^ np.uint64(1 << int(rng.integers(64))) for i in range(n)], np.uint64))
    found = set()
    for a, b in near_dups.BKTree(fps, leaf=4).links(4):
        found |= {(min(x, y), max(x, y)) for x, y in zip(a.tolist(), b.tolist()) if x != y}
    assert found == {(i, j) for j in range(len(fps)) for i in range(j) if (int(fps[i]) ^ int(fps[j])).bit_count() <= 4}


def test_large_keys_are_split_without_loss(spark):
    rng = np.random.default_rng(1)
    fps = np.unique((rng.integers(0, 1 << 12, 300).astype(np.int64)) | 0x7A00000000000000)
    d = spark.createDataFrame([(int(x),) for x in fps], "fp long")
    pairs = lambda df: {(min(r["a"], r["b"]), max(r["a"], r["b"])) for r in df.collect()}

    def classes(links):
        root = {int(x): int(x) for x in fps}

        def find(k):
            while root[k] != k:
                k = root[k]
            return k

        for a, b in links:
            root[find(a)] = find(b)
        return {frozenset(k for k in root if find(k) == r) for r in set(map(find, root))}

    assert classes(pairs(near_dups.links(d, 4, shard=50))) == classes(pairs(near_dups.links(d, 4)))


def test_mix_meets_targets(docs):
    rows = mixing.mix(docs, block_words=4, shard_words=500).collect()
    assert len(rows) == docs.count()
    total = sum(r["size"] for r in rows)
    by = {}
    for r in rows:
        assert 0 <= r["taken"] <= 2 * r["size"]
        by.setdefault(r["source"], []).append(r)
    assert abs(sum(v[0]["target"] for v in by.values()) - 1.5 * total) < 1e-6
    for v in by.values():
        assert v[0]["source_size"] == sum(r["size"] for r in v) and v[0]["target"] <= 2 * v[0]["source_size"] + 1e-9
        assert abs(sum(r["taken"] for r in v) - v[0]["target"]) <= 0.1 * v[0]["target"] + 20


@pytest.mark.parametrize("votes,seats", [([10, 5, 1], 7), ([3, 3, 3], 4), ([0, 8], 3), ([1], 9), ([100, 1, 1, 1, 1], 11)])
def test_apportionment_equals_the_quotient_rule(spark, votes, seats):
    d = spark.createDataFrame([(i, v, seats) for i, v in enumerate(votes)], "k long, v long, s long")
    got = {r["k"]: r["n_seats"] for r in mixing.apportion(d, ["k"], [], "v", "s").collect()}
    want = dict.fromkeys(range(len(votes)), 0)
    for _ in range(seats):
        want[max(want, key=lambda i: (votes[i] / (2 * want[i] + 1), -i))] += 1
    assert got == want


def test_mixed_documents_keep_columns(spark, docs):
    out = mixing.mixing_stage(spark, docs, None)
    assert out.columns == docs.columns and out.where("text is null").count() == 0
    taken = mixing.mix(docs).agg(F.sum("taken")).first()[0]
    assert out.agg(F.sum(mixing.word_count(F.col("text")))).first()[0] == taken


def test_long_texts_are_cut_at_a_word(spark):
    long = " \n".join(f"w{i}" for i in range(30_000))
    d = spark.createDataFrame([(1, long, "a"), (2, "x y z", "b")], "doc_id long, text string, source string")
    out = [r for r in mixing.mixed(d).collect() if r["doc_id"] == 1]
    assert len(out) == 2 and all(long.startswith(r["text"]) for r in out) and len({r["text"] for r in out}) == 2


def test_shards_are_a_permutation(docs):
    rows = sharding.shard_rows(docs, 7, buckets=8).collect()
    n = docs.count()
    assert sorted(r["place"] for r in rows) == list(range(n))
    sizes = Counter(r["shard"] for r in rows)
    assert max(sizes.values()) - min(sizes.values()) <= 1
    for s, k in sizes.items():
        assert sorted(r["slot"] for r in rows if r["shard"] == s) == list(range(k))
    again = sharding.shard_rows(docs.repartition(5), 7, buckets=8).collect()
    key = lambda r: (r["doc_id"] is None, r["doc_id"] or 0, r["size"], r["text_crc32"], r["place"])
    assert sorted(map(tuple, rows), key=str) == sorted(map(tuple, again), key=str) and key


def test_archives_round_trip(spark, tmp_path):
    big = "x" * 1500
    pages = spark.createDataFrame([(1, "http://a/1\r\nX: y", big), (2, "http://a/2", big), (3, None, "small"), (4, "http://b", None), (5, "u", "small"), (None, "n", "ünï")], "page_id long, url string, html string").repartition(2)
    path = f"file://{tmp_path}/warc"
    warc.write_archives(pages, path, warc.dictionary(pages))
    got = {r["page_id"]: r for r in warc.read_archives(spark, path).collect()}
    assert got[1]["record_type"] == "revisit" and got[1]["refers_to"] == 2 and got[1]["payload_bytes"] == 1500 and got[1]["url"] == "http://a/1\r\nX: y"
    assert got[2]["record_type"] == "response" and bytes(got[2]["payload"]) == big.encode()
    assert got[3]["record_type"] == got[5]["record_type"] == "response" and got[4]["payload_bytes"] == 0
    assert got[None]["payload_digest"] == hashlib.sha1("ünï".encode()).hexdigest()


def test_damaged_archives_are_told():
    import zstandard

    frame = zstandard.ZstdCompressor().compress(warc.record(1, "u", b"abc", hashlib.sha1(b"abc").hexdigest(), "response", None))
    assert [x[0] for x in warc.frames_of(frame + frame)] == [0, len(frame)]
    for bad in (frame[:-1], b"junk" + frame, frame + b"\x50\x2a\x4d\x18\x09"):
        with pytest.raises(warc.ArchiveError):
            list(warc.frames_of(bad))
    raw = warc.record(1, "u", b"abc", hashlib.sha1(b"abc").hexdigest(), "response", None)
    for broken in (raw.replace(b"abc", b"abd"), raw.replace(b"Content-Length: 3", b"Content-Length: 4"), raw.replace(b"WARC/1.1", b"WARC/9.9"), raw.replace(b"WARC-Date", b"X-Date")):
        with pytest.raises(warc.ArchiveError):
            warc.parse(broken)


def test_neighbours_have_high_recall_and_exact_scores(spark):
    rng = np.random.default_rng(0)
    rows = [(i, [float(x) for x in v]) for i, v in enumerate(rng.normal(size=(1500, 16)))] + [(9000, None), (9001, [0.0] * 16), (9002, [float("nan")] * 16), (9003, [1.0])]
    d = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = neighbours.nearest(d, d.where("vec_id % 100 = 0"), shard_rows=400).collect()
    table = np.array([np.float32(v) for _, v in rows[:1500]], float)
    hit = 0
    for q in range(0, 1500, 100):
        dist = np.sqrt(np.square(table - table[q]).sum(1))
        dist[q] = np.inf
        best = set(np.argsort(dist)[:10].tolist())
        mine = [r for r in got if r["query_id"] == q]
        assert len(mine) == 10 and all(abs(r["score"] - dist[r["vec_id"]]) < 1e-12 for r in mine)
        hit += len(best & {r["vec_id"] for r in mine})
    assert hit / 150 >= 0.9


def test_pieces_tile_their_sequences(docs):
    rows = packing.packed(docs, packing.tokenizer_path(), 512).collect()
    by = {}
    for r in rows:
        by.setdefault(r["sequence_id"], []).append(r)
    for v in by.values():
        at = 0
        for r in sorted(v, key=lambda r: r["offset"]):
            assert r["offset"] == at
            at += r["length"]
        assert at <= 512
    assert len(by) <= -(-sum(r["length"] for r in rows) // 512) + 2


def test_codec_equals_the_tokenizer():
    from tokenizers import Tokenizer

    path = packing.tokenizer_path()
    texts = ["The cat. the CAT, don't WE'LL", "Σας ΟΔΟΣ", "<|endoftext|> X<|startoftext|>", "a\x1cb c", "日本 😀🏽", "", "x!. y,, é. a., 12. b3,"]
    plain = Tokenizer.from_file(path)
    for t, ids in zip(texts, packing.WordCodec(path).ids(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == [*plain.encode(t, add_special_tokens=False).ids, 1]


def test_folding_undoes_disguises():
    for t in ("idiot", "1d10t", "ІDІОТ", "i.d-i_o.t", "ｉｄｉｏｔ", "id​iot", "(Id10t!)"):
        assert toxicity.fold(t) == " idiot "
    assert toxicity.fold(None) == toxicity.fold(" .,") == ""


def test_exceptions_excuse_hits():
    m = toxicity.Matcher(toxicity.Model(((" trash ", 5.0), (" scu", 4.0)), (" trash can ",)))
    assert m.strength(" a trash can ") == 0.0 and m.strength(" a trash talk ") > 0 and m.strength(" scumbag ") > 0


def test_learnt_lexicon_separates(spark):
    rng = np.random.default_rng(2)
    rows = [(i, " ".join(f"w{k}" for k in rng.integers(0, 300, 60)) + (" vil3stuff" if i % 5 == 0 else ""), int(i % 5 == 0)) for i in range(400)]
    d = spark.createDataFrame(rows, "doc_id long, text string, toxic int")
    model = toxicity.learn(d, d.select("doc_id", "toxic"))
    out = toxicity.scored(d.unionByName(spark.createDataFrame([(900, None, 0), (901, "", 0)], d.schema)), model, ["doc_id", "toxic"]).collect()
    assert all((r["score"] >= 0.5) == bool(r["toxic"]) for r in out)


@pytest.mark.parametrize("stage", [near_dups.near_dup_stage, substring_dedup.dedup_stage, mixing.mixing_stage, quality_rules.quality_stage, packing.packing_stage])
def test_stages_take_empty_tables(spark, docs, stage):
    assert stage(spark, docs.where("false"), None).count() == 0


def test_mixing_keeps_the_plans_of_the_driver_small(spark, docs, monkeypatch):
    lines = lambda df: df._jdf.queryExecution().optimizedPlan().toString().count("\n")
    seen = []
    monkeypatch.setattr(mixing, "materialise", lambda df, *names, real=mixing.materialise: seen.append(lines(df)) or real(df, *names))
    seen.append(lines(mixing.mixing_stage(spark, docs, None)))
    assert max(seen) <= 60


def test_near_dup_stage_keeps_one_of_each_group(spark, docs):
    out = near_dups.near_dup_stage(spark, docs, None)
    assert out.columns == docs.columns
    texts = [r["text"] for r in out.where("length(text) > 60").collect()]
    assert len(texts) == len(set(texts))


def test_similar_groups_equal_all_pairs_by_jaccard(spark):
    rng = np.random.default_rng(8)
    texts = ["", "a b", "A  b"]
    for i in range(60):  # pairs of sets of 100 that share from 70 to 99, so 0.54 to 0.98
        base = [f"t{i}x{k}" for k in range(104)]
        texts += [" ".join(base), " ".join(base[int(rng.integers(1, 31)) :] + [f"t{i}y{k}" for k in range(20 - i % 20)])]
    for i in range(60):  # one template whose bodies differ: similarity below and above 0.8 in one hot group
        body = [f"b{i}x{k}" for k in range(6 + i % 12)]
        texts.append(" ".join([f"h{k}" for k in range(100)] + body))
    sets = [frozenset(near_dups.shingle_hashes(t.encode(), 5).tolist()) for t in texts]
    root = list(range(len(texts)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    close = 0
    for i in range(len(texts)):
        for j in range(i):
            inter, union = len(sets[i] & sets[j]), len(sets[i] | sets[j])
            close += 0.7 <= inter / max(union, 1) < 0.9
            if sets[i] == sets[j] or 5 * inter >= 4 * union:
                root[find(i)] = find(j)
    assert close > 100
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").repartition(3)
    rows, groups = near_dups.similar_groups(d)
    got: dict[int, set] = {}
    for r in rows.join(groups, "uid").select("_row.doc_id", "group").collect():
        got.setdefault(r["group"], set()).add(r["doc_id"])
    want: dict[int, set] = {}
    for i in range(len(texts)):
        want.setdefault(find(i), set()).add(i)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


def test_near_dup_stage_decides_by_exact_similarity(spark):
    def pair(i, shared):  # two sets of 100 shingles with ``shared`` in common
        common = [f"c{i}x{k}" for k in range(shared + 4)]
        return [" ".join(common + [f"{side}{i}x{k}" for k in range(100 - shared)]) for side in "ab"]

    # 88 of 112 are 0.786, 89 of 111 are 0.802
    texts = [t for i in range(40) for t in pair(i, 88)] + [t for i in range(40, 80) for t in pair(i, 89)]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert sorted(r["doc_id"] for r in near_dups.near_dup_stage(spark, d, None).collect()) == [*range(80), *range(80, 160, 2)]
