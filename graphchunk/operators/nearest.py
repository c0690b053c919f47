"""The k nearest vectors of every vector by cosine, exactly: blocks of vectors meet blocks of vectors.

A product of unit vectors in single precision bounds every cosine; only pairs that can still be among the k nearest are computed in
double precision, component after component as the SQL does, and ranked by the rounded cosine, then by the smaller id.  A task holds
one block of its own and streams the others; what leaves it is k rows for each of its vectors.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

#: Most vectors of a block that looks for neighbours, and of a block that is looked through.
LEFT, RIGHT = 2048, 1024
#: Pairs that are computed exactly at once.
PAIRS = 65_536
_PACKED = "ids binary, data binary, bad binary, dim int"


def _pack(rows: int, dtype: str):
    """Cuts (id, x) into blocks; ``bad`` marks vectors that are null or hold a null."""

    def block(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        table = pa.Table.from_batches(held).combine_chunks()
        x = table.column("x").combine_chunks() if table.column("x").num_chunks != 1 else table.column("x").chunk(0)
        lists = x.to_pylist() if x.null_count or x.flatten().null_count else None
        if lists is not None:
            bad = np.array([e is None or None in e for e in lists])
            dim = max((len(e) for e in lists if e is not None), default=0)
            flat = [np.zeros(dim) if b else e for e, b in zip(lists, bad)]
            if any(len(e) != dim for e in flat):
                raise ValueError("vectors of different lengths")
            data = np.array(flat, dtype).reshape(len(flat), dim)
        else:
            bad, sizes = np.zeros(len(x), bool), np.diff(x.offsets.to_numpy())
            if len(set(sizes.tolist())) > 1:
                raise ValueError("vectors of different lengths")
            dim = int(sizes[0])
            data = x.flatten().to_numpy(zero_copy_only=False).astype(dtype)
        ids = table.column("id").to_numpy().astype(np.int64)
        return pa.RecordBatch.from_pydict({"ids": [ids.tobytes()], "data": [data.tobytes()], "bad": [bad.tobytes()], "dim": pa.array([dim], pa.int32())})

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, n = [], 0
        for batch in batches:
            while batch.num_rows:
                part = batch.slice(0, rows - n)
                batch = batch.slice(part.num_rows)
                held.append(part)
                n += part.num_rows
                if n == rows:
                    yield block(held)
                    held, n = [], 0
        if n:
            yield block(held)

    return pack


class _Block:
    """One block's vectors, their squared lengths and, in single precision, their directions."""

    def __init__(self, ids: bytes, data: bytes, bad: bytes, dim: int, dtype: str):
        self.ids, self.bad, self.dim = np.frombuffer(ids, np.int64), np.frombuffer(bad, bool), dim
        self.x = np.frombuffer(data, dtype).reshape(len(self.ids), dim).astype(np.float64)
        with np.errstate(all="ignore"):
            self.squares = _dots(self.x, self.x)
            #: no direction: the cosine is not a number, and ranks above all numbers as in the SQL
            self.nan = ~(np.isfinite(self.squares) & (self.squares > 0)) & ~self.bad
            unit = self.x / np.sqrt(self.squares)[:, None]
        unit[self.nan | self.bad] = 0.0
        self.unit = unit.astype(np.float32)


def _dots(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    """Dot products of rows, summed in the order of the components."""
    products = np.ascontiguousarray((x * y).T)
    out = np.zeros(len(x))
    for p in products:
        out += p
    return out


def _exact(a: _Block, b: _Block, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Cosines rounded to nine digits; infinite where there is none, minus infinite where a vector is null."""
    out = np.empty(len(i))
    for at in range(0, len(i), PAIRS):
        p, q = i[at : at + PAIRS], j[at : at + PAIRS]
        with np.errstate(all="ignore"):
            c = _dots(a.x[p], b.x[q]) / np.sqrt(a.squares[p] * b.squares[q])
            c = np.copysign(np.floor(np.abs(c) * 1e9 + 0.5) / 1e9, c)
        c[np.isnan(c) | a.nan[p] | b.nan[q]] = np.inf
        c[a.bad[p] | b.bad[q]] = -np.inf
        out[at : at + PAIRS] = c
    return out


class _Nearest:
    """The k best pairs so far of every vector of one block."""

    def __init__(self, block: _Block, k: int):
        self.block, self.k, n = block, k, len(block.ids)
        self.least = np.full(n, -np.inf)  # of the k-th best pair, once there are k
        self.full = np.zeros(n, bool)
        self.row, self.id, self.c = np.empty(0, np.int64), np.empty(0, np.int64), np.empty(0)
        self.fresh = 0

    def look(self, other: _Block) -> None:
        a, k = self.block, self.k
        if a.dim != other.dim and not (a.bad.all() or other.bad.all()):
            raise ValueError("vectors of different lengths")
        s = a.unit @ other.unit.T if a.dim == other.dim else np.zeros((len(a.ids), len(other.ids)), np.float32)
        s[a.nan], s[:, other.nan] = np.inf, np.inf
        s[a.bad], s[:, other.bad] = -np.inf, -np.inf
        same = a.ids[:, None] == other.ids[None, :] if np.intersect1d(a.ids, other.ids).size else None
        off = 2 * (a.dim + 8) * 2.0**-23 + 2e-9  # twice the most that single precision and rounding can be off
        least = self.least.copy()
        new = np.flatnonzero(~self.full)
        if len(new) and len(other.ids) > k:
            open_ = s[new] if same is None else np.where(same[new], -np.inf, s[new])
            least[new] = np.partition(open_, -k, axis=1)[:, -k]
        may = s >= (least - off).astype(np.float32)[:, None]
        if same is not None:
            may &= ~same
        at = np.flatnonzero(may)
        if not len(at):
            return
        i, j = np.divmod(at, len(other.ids))
        c = _exact(a, other, i, j)
        keep = (c >= self.least[i])
        self.row, self.id, self.c = np.append(self.row, i[keep]), np.append(self.id, other.ids[j[keep]]), np.append(self.c, c[keep])
        self.fresh += int(keep.sum())
        if self.fresh > len(a.ids) or not self.full.all():
            self.settle()

    def settle(self) -> None:
        """Keeps the k best pairs of each vector."""
        order = np.lexsort((self.id, -self.c, self.row))
        row = self.row[order]
        order = order[np.arange(len(row)) - np.searchsorted(row, row) < self.k]
        self.row, self.id, self.c, self.fresh = self.row[order], self.id[order], self.c[order], 0
        held = np.bincount(self.row, minlength=len(self.full))
        self.full = held == self.k
        self.least[self.full] = self.c[(np.cumsum(held) - 1)[self.full]]

    def table(self) -> pa.RecordBatch:
        self.settle()
        return pa.RecordBatch.from_pydict({"a": self.block.ids[self.row], "b": self.id, "c": self.c})


def _meet(k: int, dtype: str):
    """The k best pairs of every left block of a task; a block that comes again begins anew, as the ranking after it is over all."""

    def meet(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, best = None, None
        for batch in batches:
            for r in batch.to_pylist():
                if key != (r["ids"], r["data"]):
                    if best is not None:
                        yield best.table()
                    key, best = (r["ids"], r["data"]), _Nearest(_Block(r["ids"], r["data"], r["bad"], r["dim"], dtype), k)
                best.look(_Block(r["r_ids"], r["r_data"], r["r_bad"], r["r_dim"], dtype))
        if best is not None:
            yield best.table()

    return meet


def nearest(vectors: DataFrame, key: str, value: str, k: int) -> DataFrame:
    """(a, b): for every vector a the ids b of the k nearest others by cosine, ties to the smaller id."""
    spark = vectors.sparkSession
    rows = vectors.where(F.col(key).isNotNull()).select(F.col(key).cast("long").alias("id"), F.col(value).alias("x"))
    dtype = "float32" if dict(rows.dtypes)["x"] == "array<float>" else "float64"
    if dtype == "float64":
        rows = rows.withColumn("x", F.col("x").cast("array<double>"))
    n = rows.count()
    left = max(1, min(LEFT, -(-n // (2 * spark.sparkContext.defaultParallelism))))
    looking = rows.repartition(max(1, -(-n // left))).mapInArrow(_pack(LEFT, dtype), _PACKED)
    through = rows.mapInArrow(_pack(RIGHT, dtype), _PACKED).repartition(1).select(*[F.col(c).alias(f"r_{c}") for c in ("ids", "data", "bad", "dim")])
    pairs = looking.join(through.hint("shuffle_replicate_nl")).mapInArrow(_meet(k, dtype), "a long, b long, c double")
    best = Window.partitionBy("a").orderBy(F.desc("c"), "b")
    return pairs.withColumn("k", F.row_number().over(best)).where(F.col("k") <= k).select("a", "b")
