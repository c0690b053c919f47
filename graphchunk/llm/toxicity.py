"""Toxicity by a weighted lexicon matched with an Aho-Corasick automaton on folded texts.

Folding undoes disguises: compatibility forms, accents, look-alike Greek and Cyrillic letters, zero-width characters, digits and signs
put for letters inside words, letters parted by dots or dashes.  What is left are letters and digits in words parted by single
blanks; l, 1 and i share one letter, since either is written for the others.

A lexicon entry is a word or a beginning of words with a weight.  Hits inside an exception phrase do not count, and of several hits in
one word the heaviest does.  The total weight is normalised by text length, and a logistic curve over it gives the score.

:func:`learn` makes lexicon, exceptions and curve from labelled texts: weights are smoothed log-odds of entries over a bounded sample of
labelled rows (``sample`` rows with the least hash of doc_id), counted by one aggregation; exceptions are pairs of neighbouring words
around a hit that clean texts contain as well.

Defined results.  Null, empty and blank texts score by the curve's value at zero hits, which is below one half.  Labels that are null or
without a document are not used; with no positive label the lexicon is empty.  Repeated rows are scored each.  Extra columns are
ignored.
"""

from __future__ import annotations

import math
import re
import unicodedata
from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass, field

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.storage import materialise, tidy

#: Letters that look like Latin ones, zero-width characters, and what digits and signs stand for inside words.
LOOKALIKE = str.maketrans(
    {"а": "a", "в": "b", "г": "r", "е": "e", "и": "u", "к": "k", "м": "m", "н": "h", "о": "o", "п": "n", "р": "p", "с": "c", "т": "t", "у": "y", "х": "x", "ѕ": "s", "і": "i", "ј": "j", "һ": "h", "ԁ": "d", "ԛ": "q", "ԝ": "w"}
    | {"α": "a", "β": "b", "γ": "y", "ε": "e", "η": "n", "ι": "i", "κ": "k", "ν": "v", "ο": "o", "ρ": "p", "τ": "t", "υ": "u", "χ": "x", "ω": "w"}
)
ZERO_WIDTH = dict.fromkeys([0x00AD, 0x200B, 0x200C, 0x200D, 0x2060, 0xFEFF])
DIGITS = str.maketrans({"0": "o", "1": "i", "3": "e", "4": "a", "5": "s", "6": "g", "7": "t", "8": "b", "9": "g", "@": "a", "$": "s", "!": "i", "|": "i", "+": "t"})
#: Every ASCII character that is neither letter nor digit becomes a blank, and l becomes i.
PLAIN = str.maketrans({c: " " for c in map(chr, range(128)) if not c.isalnum()} | {"l": "i"})

MARKS = re.compile(r"[\u0300-\u036f]+")
SPELT = re.compile(r"[.\-_*·][^\W_][.\-_*·]")
SPELLED = re.compile(r"\b[^\W_](?:[.\-_*·]+[^\W_]){2,}\b")
# tokens with a digit or sign; possessive, so that other tokens are passed in one step
MIXED = re.compile(r"(?<!\S)[^\s0-9@$!|+]*+[0-9@$!|+]\S*")
OTHER = re.compile(r"[^\w\s]+")


def _read_digits(m: re.Match) -> str:
    token = m.group()
    core = token.strip("!|+.,;:?()\"'")
    if not any(c.isalpha() for c in core) or core.rstrip("@$").isalpha():
        return token
    return token.replace(core, core.translate(DIGITS), 1)


def fold(text: str | None) -> str:
    """Folded words, each with a blank before it and one after the last; '' for a text without any."""
    if not text:
        return ""
    t = text
    plain = t.isascii()
    if not plain:
        t = MARKS.sub("", unicodedata.normalize("NFKD", t.translate(ZERO_WIDTH)))
    t = t.lower()
    if not plain:
        t = t.translate(LOOKALIKE)
    if SPELT.search(t):
        t = SPELLED.sub(lambda m: re.sub(r"[.\-_*·]+", "", m.group()), t)
    t = MIXED.sub(_read_digits, t).translate(PLAIN)
    if not t.isascii():
        t = OTHER.sub(" ", t)
    t = " ".join(t.split())
    return f" {t} " if t else ""


@dataclass(frozen=True)
class Model:
    """entries: (pattern, weight), a pattern being ' word ' or ' beginning'; exceptions: ' two words '; curve: bias, factor."""

    entries: tuple[tuple[str, float], ...] = ()
    exceptions: tuple[str, ...] = ()
    curve: tuple[float, float] = (-4.0, 4.0)
    facts: dict = field(default_factory=dict, compare=False)


class Matcher:
    def __init__(self, model: Model):
        self.model = model
        self.automaton = ahocorasick.Automaton()
        for p, w in model.entries:
            self.automaton.add_word(p, (len(p), w))
        for p in model.exceptions:
            self.automaton.add_word(p, (len(p), None))
        if len(self.automaton):
            self.automaton.make_automaton()

    def hits(self, folded: str) -> list[tuple[int, float]]:
        """(start of the word, weight) of each word hit that no exception covers."""
        if not folded or not len(self.automaton):
            return []
        words: dict[int, float] = {}
        excused: list[tuple[int, int]] = []
        for end, (n, w) in self.automaton.iter(folded):
            start = end - n + 1
            if w is None:
                excused.append((start, end))
            else:
                words[start] = max(w, words.get(start, w))
        return [(s, w) for s, w in words.items() if not any(a <= s < b for a, b in excused)]

    def strength(self, folded: str, found: list[tuple[int, float]] | None = None) -> float:
        """Total weight normalised by length: long texts need more for the same strength, but never many times more."""
        found = self.hits(folded) if found is None else found
        if not found:
            return 0.0
        return min(60.0, sum(w for _, w in found)) / (1.0 + 0.05 * math.log1p(folded.count(" ")))

    def score(self, text: str | None) -> float:
        bias, factor = self.model.curve
        return 1.0 / (1.0 + math.exp(-(bias + factor * self.strength(fold(text)))))


def patterns_of(folded: str, shortest: int = 4, longest: int = 7) -> set[str]:
    """Candidate entries of a text: its words and their beginnings."""
    out = set()
    for w in set(folded.split()):
        if len(w) >= shortest - 1:
            out.add(f" {w} ")
            out.update(f" {w[:n]}" for n in range(shortest, min(longest, len(w) - 1) + 1))
    return out


def contexts_of(folded: str, matcher: Matcher) -> set[str]:
    """Pairs of neighbouring words around each hit."""
    out = set()
    for start, _ in matcher.hits(folded):
        end = folded.index(" ", start + 1)
        after = folded.find(" ", end + 1)
        before = folded.rfind(" ", 0, start)
        if after > 0:
            out.add(folded[start : after + 1])
        if before >= 0:
            out.add(folded[before : end + 1])
    return out


def _counted(sample: DataFrame, items) -> DataFrame:
    """(item, bad, good): texts with each item, by label; counted within partitions first."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counts = (Counter(), Counter())
        for batch in batches:
            for text, label in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                counts[label].update(items(text))
        keys = list(counts[0].keys() | counts[1].keys())
        for at in range(0, len(keys), 50_000):
            part = keys[at : at + 50_000]
            yield pa.RecordBatch.from_arrays([pa.array(part, pa.string()), pa.array([counts[1][k] for k in part], pa.int64()), pa.array([counts[0][k] for k in part], pa.int64())], names=["item", "bad", "good"])

    return sample.select("folded", "label").mapInArrow(run, "item string, bad long, good long").groupBy("item").agg(F.sum("bad").alias("bad"), F.sum("good").alias("good"))


def learn(docs: DataFrame, labels: DataFrame, sample: int = 20_000, least: int = 5, odds: float = 2.5, evidence: float = 36.0, entries: int = 5_000) -> Model:
    """Model from labelled rows: docs has doc_id and text, labels has doc_id and toxic.

    ``sample`` bounds the labelled rows that are read, ``entries`` the lexicon.  An entry needs ``least`` bad texts, log-odds of
    ``odds`` and a log-likelihood ratio of ``evidence``, which chance does not reach among a million candidates.
    """
    known = labels.where("doc_id is not null and toxic in (0, 1)").groupBy("doc_id").agg(F.min("toxic").cast("int").alias("label"), F.max("toxic").cast("int").alias("_other"))
    chosen = known.where("label = _other").select("doc_id", "label").orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")  # at most `sample` narrow rows

    def folded(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([fold(t) for t in batch.column(0).to_pylist()], pa.string()), batch.column(1)], names=["folded", "label"])

    texts = materialise(rows.select("text", "label").mapInArrow(folded, "folded string, label int").dropDuplicates(), "labelled")
    n = {r["label"]: r["n"] for r in texts.groupBy("label").agg(F.count(F.lit(1)).alias("n")).collect()}
    bad, good = n.get(1, 0), n.get(0, 0)
    if not bad or not good:
        return Model(facts={"bad": bad, "good": good})
    ratio = F.log((F.col("bad") + 0.5) / (bad + 1)) - F.log((F.col("good") + 0.5) / (good + 1))
    n_item, rate = F.col("bad") + F.col("good"), bad / (bad + good)
    surprise = 2 * (F.col("bad") * F.log(F.col("bad") / (n_item * rate)) + F.when(F.col("good") > 0, F.col("good") * F.log(F.col("good") / (n_item * (1 - rate)))).otherwise(0.0))
    ranked = _counted(texts, patterns_of).where(F.col("bad") >= least).withColumn("w", ratio).where((F.col("w") >= odds) & (surprise >= evidence))
    found = ranked.orderBy(F.desc(F.col("w") * F.sqrt("bad")), "item").limit(entries).collect()
    # a longer beginning is only worth its place where the shorter one it extends is not as telling
    kept: dict[str, float] = {}
    for r in sorted(found, key=lambda r: (len(r["item"]), r["item"])):
        stem = r["item"].rstrip(" ")
        shorter = [kept[stem[:k]] for k in range(4, len(stem) + (r["item"] != stem)) if stem[:k] in kept]
        if not shorter or max(shorter) < r["w"] - 1.0:
            kept[r["item"]] = r["w"]
    first = Model(tuple(sorted(kept.items())))
    matcher_of = _Lazy(first)
    spared = _counted(texts, lambda t: contexts_of(t, matcher_of())).where((F.col("good") >= 3) & (F.col("good") >= 9 * F.col("bad"))).orderBy(F.desc("good"), "item").limit(entries).collect()
    second = Model(first.entries, tuple(sorted(r["item"] for r in spared)))
    return Model(second.entries, second.exceptions, _curve(texts, second), {"bad": bad, "good": good})


class _Lazy:
    """Builds the matcher in the worker that needs it."""

    def __init__(self, model: Model):
        self.model, self.made = model, None

    def __getstate__(self):
        return {"model": self.model, "made": None}

    def __call__(self) -> Matcher:
        if self.made is None:
            self.made = Matcher(self.model)
        return self.made


def _curve(texts: DataFrame, model: Model, steps: int = 50) -> tuple[float, float]:
    """Bias and factor of the logistic curve over the strengths of the labelled sample (a ridge keeps them finite)."""
    lazy = _Lazy(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            yield pa.RecordBatch.from_arrays([pa.array([round(lazy().strength(t), 2) for t in batch.column(0).to_pylist()]), batch.column(1)], names=["x", "label"])

    table = texts.select("folded", "label").mapInArrow(run, "x double, label int").groupBy("x", "label").agg(F.count(F.lit(1)).alias("n")).collect()  # rounded: few rows
    x, y, n = (np.array([r[c] for r in table], float) for c in ("x", "label", "n"))
    design, beta = np.stack([np.ones_like(x), x], 1), np.zeros(2)
    ridge = np.diag([1e-3, 1e-2])
    for _ in range(steps):
        p = 1 / (1 + np.exp(-np.clip(design @ beta, -30, 30)))
        gradient = design.T @ (n * (y - p)) - ridge @ beta
        hessian = design.T @ (design * (n * np.maximum(p * (1 - p), 1e-9))[:, None]) + ridge
        move = np.linalg.solve(hessian, gradient)
        beta = beta + move * min(1.0, 3.0 / max(1e-12, np.abs(move).max()))
        if np.abs(move).max() < 1e-8:
            break
    return float(min(beta[0], -0.1)), float(max(beta[1], 0.0))


def scored(docs: DataFrame, model: Model, keep: list[str]) -> DataFrame:
    """The columns ``keep`` with score, n_hits and n_words of every whole text."""
    lazy = _Lazy(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matcher, (bias, factor) = lazy(), model.curve
        for batch in batches:
            score, hits, words = [], [], []
            for text in batch.column(len(keep)).to_pylist():
                folded = fold(text)
                found = matcher.hits(folded)
                score.append(1.0 / (1.0 + math.exp(-(bias + factor * matcher.strength(folded, found)))))
                hits.append(len(found))
                words.append(max(0, folded.count(" ") - 1))
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keep)], pa.array(score, pa.float64()), pa.array(hits, pa.int64()), pa.array(words, pa.int64())], names=[*keep, "score", "n_hits", "n_words"])

    plain = docs.select(*keep, F.col("text").alias("_text"))
    schema = plain.select(*keep).schema.add("score", "double").add("n_hits", "long").add("n_words", "long")
    return plain.mapInArrow(run, schema)


def held_out(doc_id="doc_id"):
    return F.coalesce(F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5 == 0, F.lit(False))


@tidy
def op1_toxicity_lexicon(spark, sf_dir):
    """Query: every document scored by a lexicon learnt from the labelled rows that are not held out."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    labels = spark.read.parquet(f"{sf_dir}/labels.parquet").where(~held_out())
    model = learn(docs, labels)
    out = scored(docs, model, ["doc_id"])
    return out.select("doc_id", held_out().alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"), "n_hits", "n_words")
