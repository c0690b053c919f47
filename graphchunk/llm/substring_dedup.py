"""Substring dedup by compaction of the De Bruijn graph of token windows.

Edges of the graph are windows of ``window`` consecutive words.  Writing out every window would multiply the corpus, so windows are
first grouped: each window is assigned to the ``anchor``-word run of least hash inside it, and consecutive windows with the same
anchor form a *piece*, a stretch of a path in the graph.  Equal windows have equal anchors, so an anchor seen once proves that none of
its windows repeats.

1. Pieces are written once.  Anchors are counted (one aggregation of two hashes per piece) and pieces with a repeated anchor are kept
   (a join).
2. Per distinct piece an aggregation tells whether all occurrences have the same successor and the same predecessor; a join brings
   that to the occurrences, and runs of pieces with only such links compact to one path, named after its first piece.  The end of a
   document counts as a branch, so that every occurrence of a path is complete.
3. Two kinds of spans are looked up at their source coordinates: the words are read there and a 128-bit BLAKE2 digest of them is taken.
   One kind is every occurrence of a path that occurs more than once, as a whole.  The other is every window of a piece whose anchor
   has different pieces (ends of shared passages, edits), in the smallest document that holds the piece: alike pieces elsewhere
   start later, and go with their paths.  Only spans whose words have the same digest are the same span; the first by (document,
   text hash, start) stays.

Words covered by a window that also starts earlier are removed.  Every step is an aggregation or an equi-join on hashed keys, whose
heaviest keys are salted; no group of occurrences meets in one task.  The 64-bit hashes only choose what is looked up: nothing is removed
because of them, and a repeat is only missed if two different runs of words share both an anchor and a content hash.

Defined results.  Null, empty and blank texts have no words.  Texts shorter than a window lose nothing.  A null doc_id counts as
smaller than all others.  Rows with the same doc_id are told apart, and ordered, by their text's hash; alike rows count as one document,
so neither is earlier than the other.  Empty tables give empty results.  Extra columns are kept by :func:`deduplicated`, whatever their
names.
"""

from __future__ import annotations

import hashlib
import re
from collections.abc import Callable, Iterator
from itertools import accumulate

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.skew import salted_join
from ..plans.storage import discard, materialise, staged, tidy
from .wordbytes import Words, joined, run_hashes, spans, texts_of

U = np.uint64
NO_ID = -(2**63)
LOW32 = 0xFFFFFFFF
WORD_AND_GAP = re.compile(rb"[^ \t-\r]+[ \t-\r]*")
GAPS, TO_SPACES = re.compile(rb"  +"), bytes.maketrans(b"\t\n\v\f\r", b" " * 5)


def pieces_of(w: Words, window: int, anchor: int) -> dict[str, np.ndarray]:
    """Pieces of all texts of a batch: text (number), pos (word), n (windows), a (anchor hash), c (content hash)."""
    n = len(w.key)
    if n < window:
        return {"text": np.zeros(0, np.int64), "pos": np.zeros(0, np.int64), "n": np.zeros(0, np.int64), "a": np.zeros(0, U), "c": np.zeros(0, U)}
    text_of, held = w.text_of(), {}
    at = np.arange(n - anchor + 1)
    hashes, windows = run_hashes(w.key, anchor, held), run_hashes(w.key, window, held)
    low = U((1 << 28) - 1)
    ranked = (hashes & ~low) | at.astype(U)  # least hash, leftmost among equals
    ranked[text_of[: len(at)] != text_of[anchor - 1 :]] = np.iinfo(U).max
    span, wide = 1, window - anchor + 1
    while 2 * span <= wide:
        ranked = np.minimum(ranked[:-span], ranked[span:])
        span *= 2
    if wide > span:
        ranked = np.minimum(ranked[: span - wide], ranked[wide - span :])
    starts = np.flatnonzero(text_of[: n - window + 1] == text_of[window - 1 :])
    chosen = (ranked[starts] & low).astype(np.int64)
    if not len(starts):
        return pieces_of(Words(pa.array([], pa.string())), window, anchor)
    # the first and the last window of a piece overlap, so that they hold all of its words
    cut = np.flatnonzero(chosen[1:] != chosen[:-1]) + 1
    head, tail = np.append(0, cut), np.append(cut, len(starts)) - 1
    first, last = starts[head], starts[tail]
    text = text_of[first]
    return {"text": text, "pos": first - w.first[text], "n": last - first + 1, "a": hashes[chosen[head]], "c": joined(joined(windows[first], windows[last]), (last - first).astype(U))}


def keyed(docs: DataFrame, *more: Column) -> DataFrame:
    """(doc, th, _text): document key, 32 bits of the text's hash, the text."""
    return docs.select(F.coalesce(F.col("doc_id"), F.lit(NO_ID)).cast("long").alias("doc"), F.xxhash64("text").bitwiseAND(F.lit(LOW32)).alias("th"), F.col("text").alias("_text"), *more)


def _pieces(docs: DataFrame, window: int, anchor: int) -> DataFrame:
    """(a, c, doc, at, n) of all pieces; ``at`` is start word and text hash in one number."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            doc, th, text = batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2)
            for start, size in spans(text):
                p = pieces_of(Words(text.slice(start, size)), window, anchor)
                row = p["text"] + start
                cols = [pa.array(c) for c in (p["a"].view(np.int64), p["c"].view(np.int64), doc[row], (p["pos"] << 32) | th[row], p["n"].astype(np.int32))]
                yield pa.RecordBatch.from_arrays(cols, names=["a", "c", "doc", "at", "n"])

    return keyed(docs).mapInArrow(run, "a long, c long, doc long, at long, n int")


BITSET_WORDS = 1 << 17


def _bit(doc: str = "doc", th: str = "th") -> Column:
    return F.pmod(F.xxhash64(doc, th), F.lit(BITSET_WORDS * 64))


def _shifted(function: str, value: Column, by: Column) -> Column:
    return F.call_function(function, value, by.cast("int"))


def bitset(keys: DataFrame) -> DataFrame:
    """A bit set over the hashes of (doc, th): at most BITSET_WORDS rows (word, mask), whatever the number of keys.

    It tells for most documents of a scan that a join has nothing for them, so that their texts need no shuffle.  With more keys
    than bits it only loses its effect, never a row.
    """
    bit = _shifted("shiftleft", F.lit(1).cast("long"), F.pmod(_bit(), F.lit(64)))
    return keys.groupBy(F.floor(_bit() / 64).alias("word")).agg(F.bit_or(bit).alias("mask"))


def marked(rows: DataFrame, bits: DataFrame, wanted: bool) -> DataFrame:
    """The rows (with doc and th) whose bit is set, or those whose bit is not."""
    keyed_rows = rows.withColumn("_bit", _bit())
    joined = keyed_rows.join(F.broadcast(bits.withColumnsRenamed({"word": "_word", "mask": "_mask"})), F.floor(F.col("_bit") / 64) == F.col("_word"), "left")
    is_set = F.coalesce(_shifted("shiftright", F.col("_mask"), F.pmod("_bit", F.lit(64))).bitwiseAND(F.lit(1)), F.lit(0)) == 1
    return joined.where(is_set if wanted else ~is_set).drop("_bit", "_word", "_mask")


def paths(found: DataFrame) -> DataFrame:
    """Compaction: (doc, th, pos, n, run, head, open) of every piece; found has doc, th, pos, n, c, ragged.

    A path's occurrence is the pieces of a ``run`` of (doc, th), and ``head``, of its first piece, names the path.  ``open`` marks pieces of
    ragged anchors in the smallest document that holds them.
    """
    in_text = Window.partitionBy("doc", "th").orderBy("pos")
    linked = materialise(
        found.select(
            "doc", "th", "pos", "n", "c", "ragged",
            F.when(F.lag(F.col("pos") + F.col("n")).over(in_text) == F.col("pos"), F.lag("c").over(in_text)).alias("prev"),
            F.when(F.lead("pos").over(in_text) == F.col("pos") + F.col("n"), F.lead("c").over(in_text)).alias("next"),
        ),
        "linked",
    )
    alone = lambda c: (F.count(c) == F.count(F.lit(1))) & (F.min(c) == F.max(c))
    of_piece = linked.groupBy("c").agg(alone("prev").alias("left_ok"), alone("next").alias("right_ok"), F.min("doc").alias("least"), F.count(F.lit(1)).alias("_n"))
    flags = materialise(of_piece, "flags")
    both = salted_join(linked, flags, ["c"], "_n", ["doc", "th"])
    goes_on = F.col("prev").isNotNull() & F.coalesce("left_ok", F.lit(False)) & F.coalesce(F.lag("right_ok").over(in_text), F.lit(False))
    runs = both.withColumn("starts", ~goes_on).withColumn("run", F.sum(F.col("starts").cast("int")).over(in_text))
    head = F.when(F.col("starts"), F.col("c")).alias("head")
    out = materialise(runs.select("doc", "th", "pos", "n", "run", head, (F.col("ragged") & (F.col("doc") == F.col("least"))).alias("open")), "runs")
    discard(linked, flags)
    return out


def occurrences(runs: DataFrame) -> DataFrame:
    """(head, doc, th, pos, total) of every occurrence of every path."""
    out = runs.groupBy("doc", "th", "run").agg(F.max("head").alias("head"), F.min("pos").alias("pos"), F.sum("n").alias("total"))
    return out.select("head", "doc", "th", "pos", F.col("total").cast("long").alias("total"))


def repeats(rows: DataFrame, key: list[str]) -> DataFrame:
    """(key, _first, _n) of the keys that occur more than once: their first (doc, th, pos) and how often they do."""
    place = F.struct("doc", "th", "pos")
    return materialise(rows.groupBy(*key).agg(F.min(place).alias("_first"), F.count(F.lit(1)).alias("_n")).where("_n > 1"), "repeats")


class Runs:
    """Digests of runs of a text's words, cut from one joined text; words beyond its end are left out."""

    def __init__(self, words: list[bytes]):
        self.text, self.n = memoryview(b" ".join(words)), len(words)
        self.at = [0, *accumulate(len(w) + 1 for w in words)]

    def digests(self, width: int, starts: range) -> list[bytes]:
        text, at, n, digest = self.text, self.at, self.n, hashlib.blake2b
        return [digest(text[at[min(p, n)] : max(at[min(p + width, n)] - 1, 0)], digest_size=16).digest() for p in starts]


def looked_up(docs: DataFrame, wanted: DataFrame, window: int) -> DataFrame:
    """(d0, d1, size, doc, th, pos): digest of the words at source coordinates.

    ``wanted`` has doc, th, pos, n (windows) and whole: whether the stretch is one span, or each of its windows one.
    """
    asked = wanted.groupBy("doc", "th").agg(F.collect_list(F.struct("pos", "n", "whole")).alias("at"))
    bits = materialise(bitset(wanted.select("doc", "th")), "lookup-bits")
    with_text = asked.join(marked(keyed(docs), bits, True), ["doc", "th"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            doc, th, at = batch.column(0).to_numpy(), batch.column(1).to_numpy(), batch.column(2)
            ends, asked = at.offsets.to_pylist(), list(zip(*(at.values.field(k).to_pylist() for k in ("pos", "n", "whole"))))
            for start, size in spans(batch.column(3)):
                found, sizes, rows, places = [], [], [], []
                for i, text in enumerate(texts_of(batch.column(3).slice(start, size)), start):
                    runs = Runs(text.split())
                    for pos, n, whole in asked[ends[i] : ends[i + 1]]:
                        width, steps = (n + window - 1, 1) if whole else (window, n)
                        found += runs.digests(width, range(pos, pos + steps))
                        sizes += [width] * steps
                        rows += [i] * steps
                        places += range(pos, pos + steps)
                halves = np.frombuffer(b"".join(found), "<i8").reshape(-1, 2)
                cols = [np.ascontiguousarray(halves[:, 0]), np.ascontiguousarray(halves[:, 1]), np.array(sizes, np.int64), doc[rows], th[rows], np.array(places, np.int64)]
                if found:
                    yield pa.RecordBatch.from_arrays([pa.array(c) for c in cols], names=["d0", "d1", "size", "doc", "th", "pos"])

    return with_text.mapInArrow(run, "d0 long, d1 long, size long, doc long, th long, pos long")


def repeated_spans(docs: DataFrame, window: int = 20, anchor: int = 6) -> DataFrame:
    """(doc, th, spans): word ranges [start, stop) of each document that repeat something earlier."""
    pieces = materialise(_pieces(docs, window, anchor), "all-pieces")
    seen = pieces.groupBy("a").agg(F.count(F.lit(1)).alias("_n"), F.min("c").alias("_lo"), F.max("c").alias("_hi"))
    seen = materialise(seen.where("_n > 1").select("a", (F.col("_lo") != F.col("_hi")).alias("ragged"), "_n"), "anchors")
    found = salted_join(pieces, seen, ["a"], "_n", ["doc", "at"])
    found = materialise(found.select("doc", F.col("at").bitwiseAND(F.lit(LOW32)).alias("th"), F.shiftright("at", 32).alias("pos"), "n", "c", "ragged"), "pieces")
    discard(seen, pieces)
    runs = paths(found.repartition("doc", "th").dropDuplicates(["doc", "th", "pos"]))
    discard(found)
    of_paths = materialise(occurrences(runs), "paths")
    again = repeats(of_paths, ["head", "total"])
    whole = salted_join(of_paths, again, ["head", "total"], "_n", ["doc", "th"]).select("doc", "th", "pos", F.col("total").cast("int").alias("n"), F.lit(True).alias("whole"))
    single = runs.where("open").select("doc", "th", "pos", "n", F.lit(False).alias("whole"))
    wanted = materialise(whole.unionByName(single), "wanted")
    discard(runs, of_paths)
    spans_ = materialise(looked_up(docs, wanted, window), "lookups")
    digest = ["d0", "d1", "size"]
    later = salted_join(spans_, repeats(spans_, digest), digest, "_n", ["doc", "th"]).where(F.struct("doc", "th", "pos") > F.col("_first"))
    out = later.groupBy("doc", "th").agg(F.collect_list(F.struct(F.col("pos").alias("start"), (F.col("pos") + F.col("size")).alias("stop"))).alias("spans"))
    out = materialise(out, "spans")
    discard(spans_)
    return out


def merged(column: pa.Array) -> list[list[dict] | None]:
    """Per row of a list column of (start, stop): the union of its ranges, as ranges apart from one another; None for null."""
    row = np.repeat(np.arange(len(column)), np.diff(column.offsets.to_numpy()))
    first, last = column.offsets[0].as_py(), column.offsets[-1].as_py()
    start, stop = (column.values.field(k).to_numpy(zero_copy_only=False)[first:last] + (row << 40) for k in ("start", "stop"))
    order = np.argsort(start, kind="stable")
    start, stop, row = start[order], np.maximum.accumulate(stop[order]), row[order]
    head = np.flatnonzero(np.append(True, start[1:] > stop[:-1])[: len(start)])
    tail = np.append(head[1:], len(start))[: len(head)] - 1
    out: list[list[dict] | None] = [[] if valid else None for valid in column.is_valid().to_pylist()]
    low = (1 << 40) - 1
    for i, a, b in zip(row[head].tolist(), (start[head] & low).tolist(), (stop[tail] & low).tolist()):
        out[i].append({"start": a, "stop": b})
    return out


def removed_words(n_words: int, ranges: list | None) -> np.ndarray:
    """Mask of the words that the ranges cover."""
    edge = np.zeros(n_words + 1, np.int64)
    for r in ranges or ():
        edge[r["start"]] += 1
        edge[r["stop"]] -= 1
    return np.cumsum(edge[:-1]) > 0


def with_spans(docs: DataFrame, found: DataFrame, make: Callable[[pa.RecordBatch, list | None], pa.RecordBatch], schema: str | object, *carried: Column) -> DataFrame:
    """``make(batch of doc, th, _text and carried columns, spans)`` over all documents; only marked texts are shuffled."""
    bits = materialise(bitset(found.select("doc", "th")), "span-bits")
    rows = keyed(docs, *carried)
    names = rows.columns

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ranges = merged(batch.column(batch.num_columns - 1)) if batch.num_columns > len(names) else [None] * batch.num_rows
            yield make(batch, ranges)

    plain = marked(rows, bits, False).select(*names).mapInArrow(run, schema)
    joined = marked(rows, bits, True).join(found, ["doc", "th"], "left").select(*names, "spans").mapInArrow(run, schema)
    return plain.unionByName(joined)


def one_spaced(text: bytes) -> bytes:
    """The words of a text joined by one space."""
    return GAPS.sub(b" ", text.translate(TO_SPACES)).strip(b" ")


def digests(batch: pa.RecordBatch, ranges: list) -> pa.RecordBatch:
    """n_words, n_removed and kept_sha256 of each document; the fourth column of the batch is doc_id."""
    n_words, n_removed, sha = [], [], []
    for text, spans_ in zip(texts_of(batch.column(2)), ranges):
        kept = one_spaced(text)
        n = kept.count(b" ") + 1 if kept else 0
        left = n
        if spans_:
            words, parts, at = kept.split(b" "), [], 0
            for r in spans_:
                parts += words[at : r["start"]]
                at = r["stop"]
            parts += words[at:]
            kept, left = b" ".join(parts), len(parts)
        n_words.append(n)
        n_removed.append(n - left)
        sha.append(hashlib.sha256(kept).hexdigest())
    return pa.RecordBatch.from_arrays([batch.column(3), pa.array(n_words, pa.int64()), pa.array(n_removed, pa.int64()), pa.array(sha, pa.string())], names=["doc_id", "n_words", "n_removed", "kept_sha256"])


@tidy
def op2_debruijn_dedup(spark, sf_dir):
    """Query: what stays of every document once repeated 20-word windows are removed."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    found = repeated_spans(docs, window=20)
    return with_spans(docs, found, digests, "doc_id long, n_words long, n_removed long, kept_sha256 string", F.col("doc_id"))


def kept_text(text: str, ranges: list | None) -> str:
    """The text without its removed words; each goes together with the white space that follows it."""
    if not ranges:
        return text
    raw = text.encode()
    parts = WORD_AND_GAP.findall(raw)
    gone = removed_words(len(parts), ranges)
    before = raw[: len(raw) - sum(map(len, parts))]
    return (before + b"".join(x for x, g in zip(parts, gone.tolist()) if not g)).decode()


def deduplicated(docs: DataFrame, window: int = 20) -> DataFrame:
    """The documents with their repeated words removed; same columns, n_chars (if there) follows the text."""
    found = repeated_spans(docs, window)
    fields = docs.columns

    def make(batch: pa.RecordBatch, ranges: list) -> pa.RecordBatch:
        row = batch.column(3)
        texts = [t.as_py() if t.is_valid else None for t in batch.column(2)]
        kept = [None if t is None else kept_text(t, r) for t, r in zip(texts, ranges)]
        cols = [pc.struct_field(row, [i]) for i in range(len(fields))]
        for i, name in enumerate(fields):
            if name == "text":
                cols[i] = pa.array(kept, cols[i].type)
            elif name == "n_chars":
                cols[i] = pa.array([None if k is None else len(k) if r else old for k, r, old in zip(kept, ranges, cols[i].to_pylist())], cols[i].type)
        return pa.RecordBatch.from_arrays(cols, names=fields)

    return with_spans(docs, found, make, docs.schema, F.struct(*[F.col(c) for c in fields]).alias("_row"))


@staged
def dedup_stage(spark, docs, sf_dir):
    """Pipeline stage: repeated spans go, documents stay."""
    return deduplicated(docs)
