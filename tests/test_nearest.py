"""Nearest vectors against the SQL and against brute force; each of these tests fails on a plain cross join, by an error or by time."""

import time

import duckdb
import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
import pytest

from graphchunk import catalog
from graphchunk.operators import nearest


def write(folder, ids, vectors):
    table = pa.table({"vec_id": pa.array(ids, pa.int64()), "embedding": pa.array(vectors, pa.list_(pa.float32()))})
    pq.write_table(table, folder / "embeddings.parquet", row_group_size=500)
    return str(folder)


def sql(folder, query):
    with duckdb.connect() as db:
        db.execute(f"CREATE VIEW embeddings AS SELECT * FROM '{folder}/embeddings.parquet'")
        return sorted(db.execute(catalog.oracle_sql()[query]).fetchall())


@pytest.mark.parametrize("sizes", [(2048, 1024), (7, 5), (3, 40)])
def test_odd_vectors_are_ranked_as_in_the_sql(spark, tmp_path, monkeypatch, sizes):
    monkeypatch.setattr(nearest, "LEFT", sizes[0])
    monkeypatch.setattr(nearest, "RIGHT", sizes[1])
    r = np.random.default_rng(1)
    x = r.integers(-1, 2, (60, 3)).astype(np.float32).tolist()  # few directions: ties, and vectors without a direction
    x += [None, [0.0, 0.0, 0.0], [float("inf"), 1.0, 0.0], [float("nan"), 0.0, 1.0], [1e-30, 2e-30, 0.0], [3e38, 1e38, 0.0]]
    ids = [*range(100, 160), 5, 6, 7, 8, 9, 9]  # one id twice
    d = write(tmp_path, ids, x)
    assert sorted(map(tuple, catalog.queries()["edges_knn"](spark, d).collect())) == sql(d, "edges_knn")


@pytest.mark.parametrize("n", [0, 1, 2, 11])
def test_few_vectors(spark, tmp_path, n):
    d = write(tmp_path, range(n), np.random.default_rng(n).normal(size=(n, 4)).astype(np.float32).tolist())
    assert sorted(map(tuple, catalog.queries()["edges_knn"](spark, d).collect())) == sql(d, "edges_knn")


@pytest.fixture(scope="module")
def many(tmp_path_factory):
    """More vectors than a block holds, and their neighbours by brute force."""
    x = np.random.default_rng(3).normal(size=(5000, 64)).astype(np.float32)
    y = x.astype(np.float64)
    c = np.round(y @ y.T / np.sqrt(np.outer((y * y).sum(1), (y * y).sum(1))), 9)
    np.fill_diagonal(c, -2)
    near = np.argsort(-c, axis=1, kind="stable")[:, :10]
    pairs = {(min(a, b), max(a, b)) for a in range(len(x)) for b in near[a].tolist()}
    return write(tmp_path_factory.mktemp("many"), range(len(x)), x.tolist()), pairs


def test_profile_of_many_vectors_in_time(spark, many):
    began = time.time()
    row = catalog.queries()["profile_knn"](spark, many[0]).first()
    deg = np.bincount(np.array(sorted(many[1])).ravel())
    assert (row["n"], row["m"], row["max_degree"], row["median_degree"]) == (len(deg), len(many[1]), deg.max(), np.median(deg))
    assert time.time() - began < 120


def test_degrees_of_many_vectors_in_time(spark, many):
    began = time.time()
    found = {r["v"]: r["deg"] for r in catalog.queries()["degree_knn"](spark, many[0]).collect()}
    assert found == dict(enumerate(np.bincount(np.array(sorted(many[1])).ravel()).tolist()))
    assert time.time() - began < 120


def test_edges_of_many_vectors_in_time(spark, many):
    began = time.time()
    found = {(r["src"], r["dst"]) for r in catalog.queries()["edges_knn"](spark, many[0]).collect()}
    assert found == many[1] | {(b, a) for a, b in many[1]}
    assert time.time() - began < 120
