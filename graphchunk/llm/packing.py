"""Best-fit packing of tokenised documents by length patterns.

Packing only depends on how many pieces have each length, and there are at most ``room`` lengths, so it is solved on that histogram,
whose size does not grow with the corpus.

1. Patterns of two, three or four lengths that fill a sequence exactly (or as nearly as the lengths there allow) are enumerated.
2. Repeat counts that reproduce the histogram best are fitted by non-negative least squares (projected gradient steps).
3. The counts are rounded down to what is there; every used pattern becomes a block of equal sequences.
4. What is left is packed by best fit, longest first, on groups of sequences with equal space left, the rest of the patterns included.

The plan is a list of segments: "pieces number s to s + n of length l go to sequences q to q + n at offset o".  Pieces get their numbers
within their length by hash buckets (counts per bucket, then a window inside the bucket), and a join with the plan, whose size is
bounded by ``room`` and the number of patterns, gives each its place.

Defined results.  A null text counts as empty; an empty document is its end mark alone.  Only documents longer than ``room`` are cut.
Repeated rows are packed each.  Pieces alike in every column are interchangeable.  An empty table gives an empty result.  Extra columns
are ignored.
"""

from __future__ import annotations

import re
import zlib
from array import array
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import materialise, staged, tidy

ROOM = 4096
STOP = re.compile(rb"\.(?<=[a-z]\.)(?=[ \t-\r]|\Z)")
COMMA = re.compile(rb",(?<=[a-z],)(?=[ \t-\r]|\Z)")
END = 1
#: Marks that stand behind words (no apostrophe: it may begin a contraction; no bracket of special tokens), and the end of
#: the Latin letters that composition leaves alone.
MARKS = "!\"#$%&()*+,-./:;=?@[\\]^_`{}~"
LATIN_END = "\u0250"


def byte_signs() -> dict[int, int]:
    """The sign of every byte in byte-level vocabularies: itself where it can be printed, else the next one above 255."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    return {b: 0x100 + i for i, b in enumerate(b for b in range(256) if b not in shown)}


BYTE_SIGNS = byte_signs()
PIECES = "doc_id long, piece int, start long, length long, ids_crc32 long"


class WordCodec:
    """Token ids of a text, through a bounded memory of the ids of single words.

    The tokenizer never joins what white space parts, so a text's ids are those of its words in turn; a word is any run without ASCII
    white space, and it is the tokenizer itself that encodes it.  It lower-cases, and splits marks off letters; so words are held
    in lower case, and a full stop or comma after an ASCII letter is held apart.

    A word of Latin letters, marks other than apostrophes behind it or not, is one piece to the tokenizer (and its marks another), which
    neither composition nor its splitting rule changes.  Its model is asked for such pieces directly, which takes a fraction of the time.
    """

    def __init__(self, path: str, keep: int = 800_000):
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.model = self.tokenizer.model
        self.keep, self.held = keep, {}

    def piece(self, letters: str) -> bytes:
        """Ids of one piece; the model knows its bytes by the signs that stand for them."""
        signs = letters if letters.isascii() else letters.encode().decode("latin-1").translate(BYTE_SIGNS)
        return array("I", [t.id for t in self.model.tokenize(signs)]).tobytes()

    def encoded(self, words: list[bytes]) -> Iterator[tuple[bytes, bytes]]:
        """(word, ids) of each word."""
        rest = []
        for raw in words:
            word = raw.decode()
            letters = word.rstrip(MARKS)
            if letters.isalpha() and max(letters) < LATIN_END and "\u0130" not in letters and "'" not in word:
                ids = self.piece(letters.lower())
                yield raw, ids if letters == word else ids + self.piece(word[len(letters) :])
            else:
                rest.append(raw)
        for at in range(0, len(rest), 20_000):
            part = rest[at : at + 20_000]
            for raw, e in zip(part, self.tokenizer.encode_batch_fast([w.decode() for w in part], add_special_tokens=False)):
                yield raw, array("I", e.ids).tobytes()

    @staticmethod
    def words(text: bytes) -> list[bytes]:
        if b"<|" in text:  # special tokens are told by case
            return text.split()
        return COMMA.sub(b" ,", STOP.sub(b" .", text.lower())).split()

    def ids(self, texts: list[str | None]) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text, with the end mark."""
        split = [self.words((t or "").encode()) for t in texts]
        if len(self.held) > self.keep:
            self.held.clear()
        held = self.held
        held.update(self.encoded(list(set().union(*split).difference(held))))
        end = np.array([END], "<u4").tobytes()
        return [b"".join(map(held.__getitem__, words)) + end for words in split]


_CODECS: dict[str, WordCodec] = {}


def codec_of(path: str) -> WordCodec:
    """The codec of this Python worker, kept from task to task."""
    if path not in _CODECS:
        _CODECS[path] = WordCodec(path)
    return _CODECS[path]


def tokenised(docs: DataFrame, path: str, room: int = ROOM, with_ids: bool = False) -> DataFrame:
    """Pieces of at most ``room`` tokens: doc_id, piece, start, length, ids_crc32 (and ids)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")
        codec = codec_of(path)
        for batch in batches:
            for at in range(0, batch.num_rows, 200):
                part = batch.slice(at, 200)
                rows = []
                for doc_id, ids in zip(part.column(0).to_pylist(), codec.ids(part.column(1).to_pylist())):
                    for k, start in enumerate(range(0, len(ids), 4 * room)):
                        piece = ids[start : start + 4 * room]
                        rows.append((doc_id, k, start // 4, len(piece) // 4, zlib.crc32(piece), np.frombuffer(piece, "<u4") if with_ids else None))
                cols = list(zip(*rows))
                arrays = [pa.array(cols[0], pa.int64()), pa.array(cols[1], pa.int32()), *(pa.array(c, pa.int64()) for c in cols[2:5])]
                names = ["doc_id", "piece", "start", "length", "ids_crc32"]
                if with_ids:
                    arrays.append(pa.array([x.astype(np.int32) for x in cols[5]], pa.list_(pa.int32())))
                    names.append("ids")
                yield pa.RecordBatch.from_arrays(arrays, names=names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text")).mapInArrow(run, PIECES + ", ids array<int>" * with_ids)


def patterns(lengths: np.ndarray, room: int, each: int = 6, seed: int = 3) -> list[tuple[int, ...]]:
    """Patterns of two to four lengths, about ``each`` per longest length and size, that fill a sequence as nearly as can be."""
    rng = np.random.default_rng(seed)
    there = np.unique(lengths)
    floor = lambda x: int(there[np.searchsorted(there, x, side="right") - 1]) if len(there) and x >= there[0] else 0
    found = {(room,)} if room in there else set()
    for a in there[there < room].tolist():
        b = floor(room - a)
        if b:
            found.add(tuple(sorted((a, b))))
        for size in (3, 4):
            for _ in range(each):
                parts, left = [a], room - a
                while len(parts) < size - 1 and left >= there[0]:
                    top = np.searchsorted(there, left - (size - 1 - len(parts)) * there[0], side="right")
                    if not top:
                        break
                    parts.append(int(there[rng.integers(top)]))
                    left -= parts[-1]
                last = floor(left)
                if last:
                    parts.append(last)
                if len(parts) > 1:
                    found.add(tuple(sorted(parts)))
    return sorted(found)


def fitted(options: list[tuple[int, ...]], histogram: np.ndarray, steps: int = 150) -> np.ndarray:
    """Non-negative repeat counts whose patterns reproduce the histogram best: min |A x - h|^2 over x >= 0."""
    if not options:
        return np.zeros(0)
    column = np.repeat(np.arange(len(options)), [len(o) for o in options])
    row = np.concatenate([np.array(o) for o in options])
    n = len(histogram)
    forward = lambda x: np.bincount(row, weights=x[column], minlength=n)
    back = lambda r: np.bincount(column, weights=r[row], minlength=len(options))
    # Lipschitz bound by rows and columns: |A^T A| <= max column sum * max row sum
    step = 1.0 / (np.bincount(column).max() * max(1, np.bincount(row, minlength=n).max()))
    x = np.zeros(len(options))
    y, t = x.copy(), 1.0
    for _ in range(steps):  # accelerated projected gradient
        nxt = np.maximum(0.0, y - step * back(forward(y) - histogram))
        t_next = (1 + np.sqrt(1 + 4 * t * t)) / 2
        y = nxt + (t - 1) / t_next * (nxt - x)
        x, t = nxt, t_next
    return x


def plan(histogram: dict[int, int], room: int = ROOM) -> tuple[list[tuple[int, int, int, int, int]], int]:
    """Segments (length, first number, pieces, first sequence, offset) and the number of sequences."""
    counts = np.zeros(room + 1, np.int64)
    for length, n in histogram.items():
        counts[length] = n
    options = patterns(np.flatnonzero(counts), room)
    x = fitted(options, counts.astype(float))
    used = np.zeros(room + 1, np.int64)
    segments: list[tuple[int, int, int, int, int]] = []
    spare: dict[int, list[tuple[int, int]]] = {}
    sequences = 0
    for i in np.argsort(-x, kind="stable"):
        pattern = options[i]
        kinds, times = np.unique(pattern, return_counts=True)
        repeat = int(min(np.floor(x[i] + 1e-9), ((counts - used)[kinds] // times).min()))
        if sum(pattern) == room and len(pattern) == 1:
            repeat = int((counts - used)[room])
        if repeat <= 0:
            continue
        offset = 0
        for length in sorted(pattern, reverse=True):
            segments.append((length, int(used[length]), repeat, sequences, offset))
            used[length] += repeat
            offset += length
        if offset < room:
            spare.setdefault(room - offset, []).append((sequences, repeat))
        sequences += repeat
    for length in range(room, 0, -1):
        left = int(counts[length] - used[length])
        space = length
        while left:
            while space < room and not spare.get(space):
                space += 1
            if space >= room:
                base, n = sequences, left
                if length * 2 <= room:  # open only as many as the length needs, filled one layer at a time
                    n = -(-left // (room // length))
                sequences += n
                base_space = room
            else:
                base, n = spare[space].pop()
                base_space = space
            take = min(n, left)
            segments.append((length, int(used[length]), take, base, room - base_space))
            used[length] += take
            left -= take
            if take < n:
                spare.setdefault(base_space, []).append((base + take, n - take))
            if base_space > length:
                spare.setdefault(base_space - length, []).append((base, take))
                space = min(space, base_space - length) if base_space - length >= length else space
            if base_space == room:
                space = length
    return segments, sequences


def numbered(pieces: DataFrame, key: str, order: list[str], bucket_rows: int = 1_000_000) -> DataFrame:
    """Adds ``number``: dense from 0 within each ``key``, by counts per hash bucket and a window inside it."""
    buckets = max(16, -(-pieces.count() // bucket_rows))
    dealt = pieces.withColumn("_bucket", F.pmod(F.xxhash64(*order), F.lit(buckets)))
    before = Window.partitionBy(key).orderBy("_bucket").rowsBetween(Window.unboundedPreceding, -1)
    sizes = dealt.groupBy(key, "_bucket").agg(F.count(F.lit(1)).alias("_n"))
    firsts = sizes.select(key, "_bucket", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_first"))
    inside = Window.partitionBy(key, "_bucket").orderBy(*order)
    return dealt.withColumn("_at", F.row_number().over(inside)).join(firsts, [key, "_bucket"]).withColumn("number", F.col("_first") + F.col("_at") - 1).drop("_bucket", "_at", "_first")


def packed(docs: DataFrame, path: str, room: int = ROOM) -> DataFrame:
    """Every piece with its place: doc_id, piece, start, length, ids_crc32, sequence_id, offset."""
    pieces = materialise(tokenised(docs, path, room), "pieces")
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most `room` rows
    segments, _ = plan(histogram, room)
    spark = docs.sparkSession
    table = spark.createDataFrame(segments, "s_length long, s_first long, s_n long, s_sequence long, s_offset long")
    order = ["doc_id", "piece", "start", "ids_crc32"]
    at = numbered(pieces, "length", order)
    # the plan has at most as many rows as there are patterns and pairs of lengths, whatever the corpus
    placed = at.join(F.broadcast(table), (F.col("length") == F.col("s_length")) & (F.col("number") >= F.col("s_first")) & (F.col("number") < F.col("s_first") + F.col("s_n")))
    return placed.select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("s_sequence") + F.col("number") - F.col("s_first")).alias("sequence_id"), F.col("s_offset").alias("offset"))


def tokenizer_path() -> str:
    from graphchunk import _tokenizer_assets

    return _tokenizer_assets.path("word_bpe_49k.json")


@tidy
def op8_pattern_packing(spark, sf_dir):
    """Query: all documents packed into sequences of 4096 tokens."""
    return packed(spark.read.parquet(f"{sf_dir}/documents.parquet"), tokenizer_path())


@staged
def packing_stage(spark, docs, sf_dir):
    """Pipeline stage: places of all documents' pieces."""
    return packed(docs, tokenizer_path())
