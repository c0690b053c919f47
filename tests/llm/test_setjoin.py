"""The exact set join under forced splits, and odd inputs of the near-duplicate stage."""

import numpy as np
import pyarrow as pa
import pytest

from graphchunk.llm import near_dups, setjoin

COLUMNS = ["key", "n", "node", "rest"]


def batches_of(table, cuts):
    for part in np.split(table, cuts):
        yield pa.RecordBatch.from_arrays([pa.array(np.ascontiguousarray(c)) for c in part.T], names=COLUMNS[: table.shape[1]] + ["label"][: table.shape[1] - 4])


def test_keys_with_one_node_go_wherever_batches_break():
    rng = np.random.default_rng(3)
    t = np.stack([rng.integers(0, 40, 120), np.full(120, 5), rng.integers(0, 6, 120), np.full(120, 2)], 1)
    t = t[np.lexsort((t[:, 2], t[:, 0]))]
    nodes: dict = {}
    for k, _, node, _ in t.tolist():
        nodes.setdefault(k, set()).add(node)
    want = sorted((k, n) for k, s in nodes.items() if len(s) > 1 for n in s)
    for size in (1, 2, 7, 120):
        got = [(r["key"], r["node"]) for b in setjoin._several(batches_of(t, range(size, 120, size))) for r in b.to_pylist()]
        assert sorted(got) == want


def test_cross_pairs_equal_all_pairs():
    rng = np.random.default_rng(5)
    t = np.stack([rng.integers(0, 6, 90), rng.integers(40, 60, 90), np.arange(90), rng.integers(36, 56, 90), rng.integers(0, 4, 90)], 1)
    t = t[np.argsort(t[:, 0], kind="stable")]
    want = {tuple(sorted((int(a[2]), int(b[2])))) for a in t for b in t if a[0] == b[0] and a[2] < b[2] and a[4] != b[4] and 9 * min(a[3], b[3]) >= 4 * (a[1] + b[1]) and 5 * min(a[1], b[1]) >= 4 * max(a[1], b[1])}
    got = {tuple(sorted((r["a"], r["b"]))) for b in setjoin._cross_pairs(batches_of(t, range(11, 90, 11))) for r in b.to_pylist()}
    assert got == want and len(want) > 20


@pytest.mark.parametrize("most", [5, 20_000])
def test_classes_do_not_depend_on_blocks(spark, monkeypatch, most):
    monkeypatch.setattr(setjoin, "MOST", most)
    rng = np.random.default_rng(6)
    texts = []
    for i in range(40):  # one template; every body differs, at similarities around the threshold
        texts.append(" ".join([f"h{k}" for k in range(80)] + [f"b{i}x{k}" for k in range(4 + i % 10)]))
    sets = [frozenset(near_dups.word_shingles(t.encode(), 5).tolist()) for t in texts]
    root = list(range(len(texts)))

    def find(k):
        while root[k] != k:
            k = root[k]
        return k

    for i in range(len(texts)):
        for j in range(i):
            if 9 * len(sets[i] & sets[j]) >= 4 * (len(sets[i]) + len(sets[j])):
                root[find(i)] = find(j)
    d = spark.createDataFrame([(int(i), texts[i]) for i in rng.permutation(len(texts))], "doc_id long, text string")
    rows, groups = near_dups.similar_groups(d)
    got: dict = {}
    for r in rows.join(groups, "uid").select("_row.doc_id", "group").collect():
        got.setdefault(r["group"], set()).add(r["doc_id"])
    want: dict = {}
    for i in range(len(texts)):
        want.setdefault(find(i), set()).add(i)
    assert sorted(map(sorted, got.values())) == sorted(map(sorted, want.values()))


def test_stage_with_nulls_ties_long_texts_and_clashing_columns(spark):
    long = " ".join(f"l{i}" for i in range(40_000))
    rows = [(None, "a b c", "x"), (1, "A b  c", "x"), (2, None, None), (3, "", "y"), (3, "", "y"), (4, long, "z"), (5, long + " end", "z"), (6, "other", "z")]
    d = spark.createDataFrame(rows, "doc_id long, text string, node string")
    out = near_dups.near_dup_stage(spark, d, None)
    assert out.columns == d.columns and sorted(r["doc_id"] for r in out.collect()) == [1, 2, 4, 6]


def test_signatures_differ_in_no_more_cells_than_sets_in_elements():
    rng = np.random.default_rng(7)
    for n in (1, 30, 900, 5000):
        x, new = rng.integers(0, 2**64, n, np.uint64), rng.integers(0, 2**64, n, np.uint64)
        for k in (0, n // 5, n):
            y = np.concatenate([x[k:], new[:k]])
            for cells in (setjoin.PARITIES, setjoin.WIDE):
                a, b = (np.frombuffer(setjoin.signature(z, cells), np.uint8) for z in (x, y))
                assert np.bitwise_count(a ^ b).sum() <= 2 * k


@pytest.mark.parametrize("tail, links", [(22, False), (5, True)])
def test_candidates_of_a_large_group_grow_with_its_texts(spark, monkeypatch, tail, links):
    """Texts of one template, all just below the threshold or all linked: what tasks give out is bounded by the number of rows, not of pairs."""
    made = []

    def counted(pairs, label, real=setjoin.distinct_pairs):
        out = real(pairs, label)
        made.append(out.count())
        return out

    monkeypatch.setattr(setjoin, "distinct_pairs", counted)
    texts = [" ".join([f"h{k}" for k in range(100)] + [f"b{i}x{k}" for k in range(tail)]) for i in range(90)]
    d = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    assert near_dups.similar_groups(d)[1].select("group").distinct().count() == (1 if links else 90)
    assert sum(made) <= 8 * len(texts)


def test_pairs_of_one_set_with_very_many(spark, monkeypatch):
    """A set in over 512 pairs of a slice is dealt out, others are not; sets are joined once either way, without counting them first."""
    base = [f"h{k}" for k in range(60)]
    texts = [" ".join(base)] + [" ".join(base + [f"b{i}x{k}" for k in range(5 if i % 3 else 30)]) for i in range(1, 1301)]
    rows = spark.createDataFrame([(i, i, t) for i, t in enumerate(texts)], "uid long, node long, text string")
    salted = []
    monkeypatch.setattr(setjoin, "salted_join", lambda *a, real=setjoin.salted_join, **k: salted.append("shingles" in str(k["weights"].columns)) or real(*a, **k))
    for last, hot in ((1301, True), (40, False)):
        pairs = spark.range(1, last).selectExpr("0L AS a", "id AS b")
        out = setjoin.similar_pairs(pairs, rows, rows.select("node", "uid"), lambda r: near_dups._sets(r, 5), "test")
        assert sorted((r["a"], r["b"]) for r in out.collect()) == [(0, i) for i in range(1, last) if i % 3]
        assert bool(salted) == hot and not any(salted)
        salted.clear()


def test_tasks_compare_a_group_and_give_out_a_forest():
    rng = np.random.default_rng(8)
    common = rng.integers(-(2**63), 2**63, 400)
    sets = [np.sort(np.concatenate([common, rng.integers(-(2**63), 2**63, 30 + 5 * (i % 9))])) for i in range(60)]
    t = np.array([[k, len(s), i, len(s), i] for k in range(3) for i, s in enumerate(sets)])
    sigs = [setjoin.signature(sets[i]) for i in t[:, 2]]
    names = [*COLUMNS, "label"]
    batches = [pa.RecordBatch.from_arrays([*(pa.array(np.ascontiguousarray(c)) for c in t[at : at + 50].T), pa.array(sigs[at : at + 50], pa.binary())], names=[*names, "sig"]) for at in range(0, len(t), 50)]
    groups = {tuple(r.values()) for b in setjoin._groups(iter(batches)) for r in b.to_pylist()}
    assert len(groups) == 60  # the three keys have one and the same group
    rows = sorted(groups)
    shingles = pa.array([sets[r[2]].tolist() for r in rows], pa.list_(pa.int64()))
    batch = pa.RecordBatch.from_arrays([*(pa.array(c) for c in zip(*rows)), shingles], names=[*names, "shingles"])
    links = [(r["a"], r["b"]) for b in setjoin._forest(iter([batch])) for r in b.to_pylist()]
    assert len(links) == 59 and all(setjoin._similar(sets[a], sets[b]) for a, b in links)
