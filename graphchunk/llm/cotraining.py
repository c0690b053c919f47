"""Quality classifier by co-training of two views of a document.

*Content*: the set of its words, hashed to ``DIMS`` indicators.  *Metadata*: where it comes from and how it is laid out (language, source,
recorded length, words, word length, signs, repeated lines and runs).  Both views start from the same labelled documents.  In every
round each classifier labels a pool of unlabelled documents, and those it is surest of join the other one's training set with
that label.  At the end each view is calibrated by a logistic curve of its own, fitted on labelled documents that neither has seen, and a
logistic curve over the two calibrated log-odds gives the score of every document.

Training reads a bounded sample: ``labelled`` and ``pool`` documents with the least hash of doc_id, whose features are collected
(some hundred numbers each).  Every document is scored, on its whole text, in one Arrow pass.

Defined results.  Null texts have no words and are scored by their metadata; null language, source or length are values of their own.
Labels that contradict each other within a doc_id do not count.  Without labels of both kinds every score is one half.  Repeated rows are scored each; extra columns are ignored; an empty table gives an
empty result.
"""

from __future__ import annotations

import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .quality_rules import COUNTS, counts
from .wordbytes import Words, spans

DIMS = 1 << 13
KINDS = 48  # buckets of language and source
META = 8 + KINDS


def content_of(column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(document, dimension) of every distinct hashed word of every document, in document order."""
    w = Words(column)
    pairs = np.unique(w.text_of() * DIMS + (w.key % np.uint64(DIMS)).astype(np.int64))
    return pairs // DIMS, pairs % DIMS


def metadata_of(column: pa.Array, lang: list, source: list, n_chars: list) -> np.ndarray:
    """One row of META numbers per document."""
    c = counts(column)
    n = np.maximum(c["n_words"], 1).astype(float)
    chars = np.array([-1.0 if x is None else float(x) for x in n_chars])
    out = np.zeros((len(n), META))
    out[:, 0] = 1.0
    out[:, 1] = np.log1p(np.maximum(chars, 0)) / 8
    out[:, 2] = chars < 0
    out[:, 3] = np.log1p(n) / 8
    out[:, 4] = c["word_chars"] / n / 8
    out[:, 5:8] = np.sqrt(np.stack([c[k] / n for k in COUNTS[2:]], 1))
    for i, (a, b) in enumerate(zip(lang, source)):
        out[i, 8 + zlib.crc32(f"lang {a}".encode()) % KINDS] = 1.0
        out[i, 8 + zlib.crc32(f"source {b}".encode()) % KINDS] += 1.0
    return out


@dataclass(frozen=True)
class Model:
    content: np.ndarray  # DIMS weights and a bias
    metadata: np.ndarray
    curves: np.ndarray  # per view: bias and factor of its calibration
    combine: np.ndarray  # bias and a factor for each view's calibrated log-odds
    known: bool = True


def _sigmoid(x):
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


class Bags:
    """Sparse indicator rows."""

    def __init__(self, rows: list[np.ndarray]):
        self.n = len(rows)
        size = np.array([len(r) for r in rows], int)
        self.row = np.repeat(np.arange(self.n), size)
        self.dim = np.concatenate(rows).astype(int) if self.n else np.zeros(0, int)
        self.scale = 1 / np.sqrt(np.maximum(size, 1))

    def logits(self, w: np.ndarray) -> np.ndarray:
        return np.bincount(self.row, weights=w[self.dim], minlength=self.n) * self.scale + w[DIMS]

    def gradient(self, r: np.ndarray) -> np.ndarray:
        g = np.bincount(self.dim, weights=(r * self.scale)[self.row], minlength=DIMS)
        return np.append(g, r.sum())


class Dense:
    def __init__(self, x: np.ndarray):
        self.x = x

    def logits(self, w):
        return self.x @ w

    def gradient(self, r):
        return self.x.T @ r


def fit(view, n_weights: int, y: np.ndarray, use: np.ndarray, steps: int = 150, ridge: float = 1e-3, rate: float = 0.1) -> np.ndarray:
    """Logistic weights by full-batch Adam; classes count alike."""
    w, m, v = np.zeros(n_weights), np.zeros(n_weights), np.zeros(n_weights)
    share = np.where(y == 1, 0.5 / max(1, (use & (y == 1)).sum()), 0.5 / max(1, (use & (y == 0)).sum())) * use
    for t in range(1, steps + 1):
        g = view.gradient(share * (_sigmoid(view.logits(w)) - y)) + ridge * w / n_weights
        m, v = 0.9 * m + 0.1 * g, 0.999 * v + 0.001 * g * g
        w = w - rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return w


def cotrain(bags: Bags, meta: Dense, labels: np.ndarray, calibrate: np.ndarray, rounds: int = 4, share: float = 0.05, sure: float = 0.9) -> Model:
    """Labels: 1, 0, or -1 for the pool; ``calibrate`` marks labelled rows kept for calibration."""
    views = ((bags, DIMS + 1), (meta, META))
    taught = [np.where(calibrate, -1, labels) for _ in views]
    pool = labels < 0
    weights = [np.zeros(n) for _, n in views]
    for r in range(rounds + 1):
        weights = [fit(v, n, np.maximum(y, 0), y >= 0) for (v, n), y in zip(views, taught)]
        if r == rounds:
            break
        for i, (v, _) in enumerate(views):
            p, other = _sigmoid(v.logits(weights[i])), taught[1 - i]
            for kind in (0, 1):
                trust = np.where(pool & (other < 0), p if kind else 1 - p, 0.0)
                best = np.argsort(-trust, kind="stable")[: max(1, int(share * pool.sum() / 2))]
                other[best[trust[best] >= sure]] = kind
    use = calibrate if len(np.unique(labels[calibrate])) == 2 else labels >= 0
    y = labels[use].astype(float)
    logits = [v.logits(w)[use] for (v, _), w in zip(views, weights)]
    curves = np.stack([_curve(x[:, None], y, np.array([0.0, 1.0])) for x in logits])
    odds = np.stack([c[0] + c[1] * x for c, x in zip(curves, logits)], 1)
    return Model(weights[0], weights[1], curves, _curve(odds, y, np.array([0.0, 0.5, 0.5])))


def _curve(x: np.ndarray, y: np.ndarray, start: np.ndarray) -> np.ndarray:
    """Bias and factors of a logistic curve, by Newton steps with a ridge."""
    x, beta = np.column_stack([np.ones(len(x)), x]), start
    for _ in range(30):
        p = _sigmoid(x @ beta)
        h = x.T @ (x * np.maximum(p * (1 - p), 1e-6)[:, None]) + 0.1 * np.eye(len(beta))
        move = np.linalg.solve(h, x.T @ (y - p) - 0.1 * beta)
        beta = beta + move * min(1.0, 2.0 / max(1e-12, np.abs(move).max()))
    return beta


def learn(docs: DataFrame, labels: DataFrame, labelled: int = 6000, pool: int = 6000, **options) -> Model:
    """Model from docs (doc_id, text, lang, source, n_chars) and labels (doc_id, quality)."""
    known = labels.where("doc_id is not null and quality in (0, 1)").groupBy("doc_id").agg(F.min("quality").cast("int").alias("label"), F.max("quality").cast("int").alias("_other"))
    known = known.where("label = _other").drop("_other")
    chosen = known.orderBy(F.xxhash64("doc_id"), "doc_id").limit(labelled)
    free = docs.select("doc_id").where("doc_id is not null").join(labels.select("doc_id"), "doc_id", "left_anti").orderBy(F.xxhash64("doc_id"), "doc_id").limit(pool)
    ids = chosen.unionByName(free.select("doc_id", F.lit(-1).alias("label")))
    rows = docs.select("doc_id", "text", "lang", "source", "n_chars").join(F.broadcast(ids), "doc_id")  # at most labelled + pool ids

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, n in spans(batch.column(1)):
                b = batch.slice(at, n)
                doc, dim = content_of(b.column(1))
                meta = metadata_of(b.column(1), b.column(2).to_pylist(), b.column(3).to_pylist(), b.column(4).to_pylist())
                cuts = np.searchsorted(doc, np.arange(1, n))
                yield pa.RecordBatch.from_arrays([b.column(0), b.column(5), pa.array([x.astype(np.int32) for x in np.split(dim, cuts)], pa.list_(pa.int32())), pa.array(list(meta), pa.list_(pa.float64()))], names=["doc_id", "label", "dims", "meta"])

    table = rows.mapInArrow(run, "doc_id long, label int, dims array<int>, meta array<double>").toArrow()
    if not table.num_rows:
        return UNKNOWN
    order = np.argsort(table["doc_id"].to_numpy(), kind="stable")
    y = table["label"].to_numpy()[order].astype(int)
    if len(np.unique(y[y >= 0])) < 2:
        return UNKNOWN
    dims, meta = table["dims"].combine_chunks(), table["meta"].combine_chunks().flatten().to_numpy().reshape(-1, META)
    flat, ends = dims.values.to_numpy(), dims.offsets.to_numpy()
    calibrate = (y >= 0) & np.array([zlib.crc32(f"fold {i}".encode()) % 5 == 0 for i in table["doc_id"].to_numpy()[order]])
    return cotrain(Bags([flat[ends[i] : ends[i + 1]] for i in order]), Dense(meta[order]), y, calibrate, **options)


#: What is learnt where labels of one kind are missing: every score is one half.
UNKNOWN = Model(np.zeros(DIMS + 1), np.zeros(META), np.zeros((2, 2)), np.zeros(3), False)


def scored(docs: DataFrame, model: Model, keep: list[str]) -> DataFrame:
    """The columns ``keep`` with score, content_score and metadata_score of every document."""
    k = len(keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at, n in spans(batch.column(k)):
                b = batch.slice(at, n)
                doc, dim = content_of(b.column(k))
                size = np.maximum(np.bincount(doc, minlength=n), 1)
                a = np.bincount(doc, weights=model.content[dim], minlength=n) / np.sqrt(size) + model.content[DIMS]
                m = metadata_of(b.column(k), *(b.column(k + i).to_pylist() for i in (1, 2, 3))) @ model.metadata
                a, m = (c[0] + c[1] * x for c, x in zip(model.curves, (a, m)))
                score = _sigmoid(model.combine[0] + model.combine[1] * a + model.combine[2] * m)
                yield pa.RecordBatch.from_arrays([*b.columns[:k], *(pa.array(x, pa.float64()) for x in (score, _sigmoid(a), _sigmoid(m)))], names=[*keep, "score", "content_score", "metadata_score"])

    plain = docs.select(*keep, F.col("text").alias("_text"), F.col("lang").alias("_lang"), F.col("source").alias("_source"), F.col("n_chars").alias("_n_chars"))
    schema = plain.select(*keep).schema
    for c in ("score", "content_score", "metadata_score"):
        schema = schema.add(c, "double")
    return plain.mapInArrow(run, schema)


def op6_cotraining_quality(spark, sf_dir):
    """Query: quality of every document; labels of held-out rows (crc32 of doc_id divisible by 5) are not used."""
    from .toxicity import held_out

    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet")
    usable = labels.select("doc_id", F.when(~held_out(), F.col("quality")).alias("quality"))
    out = scored(docs, learn(docs, usable), ["doc_id"])
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "content_score", "metadata_score")
