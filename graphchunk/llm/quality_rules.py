"""Quality rules: base counts of a text, and robust multivariate outliers per language and source.

The base counts are taken in one Arrow pass over the texts; what follows works on a narrow table of statistics.  For
each group of documents with the same language and source, location and scatter are minimum-covariance-determinant
estimates, found by concentration steps over *all* rows of the group: every step is one aggregation that sums, per group, the
vectors and products of the rows within the group's current cut-off distance.  Only the sums of a group (a row of 1 + d +
d (d + 1) / 2 numbers) reach Python, where they are turned into the next centre and inverse scatter.

Starts.  One start is the median and scaled median absolute deviation of each statistic in the group, the others are the mean and
scatter of some sixty rows chosen by hash.  Step: distances to the current estimate; the nearest three quarters (by an approximate
percentile of the distance, merged over partitions) give the next estimate.  After one step from every start the one whose
scatter has the least determinant goes on, and of the steps that follow the one of least determinant is taken.  Its scatter is
scaled so that the group's median squared distance is that of a chi-square law.  A document is rejected if its squared
Mahalanobis distance exceeds ``cut`` times the ``tail`` quantile.

Defined results.  Null texts and texts without words have all counts 0 and fail the base rules.  Null language or source
are values of their own.  Groups with fewer than ``least`` judged documents use the estimate of their language, then
that of all documents; with too few documents altogether nothing is rejected beyond the base rules.  Ties do not matter,
repeated rows count as often as they stand there, extra columns are kept by :func:`judge`.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.storage import discard, materialise, staged, tidy
from .wordbytes import spans, texts_of

COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
SYMBOLS, GAPS = b"#*$%&|<>", b" \t\n\r\x0b\x0c"
FEATURES = ("f_len", "f_word", "f_symbol", "f_lines", "f_repeat")
#: Least standard deviations: length alone is no fault; repeats come in bursts (a quoted passage, a licence line), so their scale is never small.
FLOORS = (0.8, 0.1, 0.1, 0.15, 0.2)


def repeat_words(words: list[bytes]) -> int:
    """Words covered by three-word windows that occur twice or more; words are numbered within the text, so nothing is hashed."""
    if len(words) < 4:
        return 0
    number = {w: i for i, w in enumerate(dict.fromkeys(words))}
    at = np.fromiter(map(number.__getitem__, words), np.int64, len(words))
    _, pairs = np.unique(at[:-1] * len(number) + at[1:], return_inverse=True)
    _, which, times = np.unique(pairs[:-1] * len(number) + at[2:], return_inverse=True, return_counts=True)
    twice = np.flatnonzero(times[which] > 1)
    covered = np.zeros(len(words), bool)
    for k in range(3):
        covered[twice + k] = True
    return int(covered.sum())


def counts_of(text: bytes) -> tuple[int, ...]:
    """Base counts of one text, in the order of COUNTS."""
    words = text.split()
    lines = [x for x in text.split(b"\n") if x.strip(GAPS)]
    return len(words), len(text.translate(None, GAPS).decode()), len(text) - len(text.translate(None, SYMBOLS)), len(lines) - len(set(lines)), repeat_words(words)


def counts(column: pa.Array) -> dict[str, np.ndarray]:
    """Base counts of each text of a batch."""
    found = np.array([counts_of(t) for t in texts_of(column)], np.int64).reshape(-1, len(COUNTS))
    return {name: np.ascontiguousarray(found[:, i]) for i, name in enumerate(COUNTS)}


def with_counts(docs: DataFrame, keep: list[str]) -> DataFrame:
    """The columns ``keep`` and the base counts of every document; the text is a column or a field of ``_row``."""
    inside = "_row" in keep
    plain = docs.select(*keep) if inside else docs.select(*keep, F.col("text").alias("_text"))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            texts = pa.compute.struct_field(batch.column("_row"), "text") if inside else batch.column("_text")
            for at, n in spans(texts):
                part = batch.slice(at, n)
                found = counts(texts.slice(at, n))
                arrays = [part.column(k) for k in keep] + [pa.array(found[c], pa.int64()) for c in COUNTS]
                yield pa.RecordBatch.from_arrays(arrays, names=[*keep, *COUNTS])

    schema = plain.select(*keep).schema
    for c in COUNTS:
        schema = schema.add(c, "long")
    return plain.mapInArrow(run, schema)


def base_failed() -> Column:
    return (F.col("n_words") < 50) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words"))


def features() -> list[Column]:
    """Statistics on scales on which ordinary documents are roughly symmetric."""
    n = F.greatest(F.col("n_words"), F.lit(1)).cast("double")
    return [
        F.log1p(n).alias("f_len"),
        F.log((F.col("word_chars") + 1) / n).alias("f_word"),
        F.sqrt(F.col("n_symbols") / n).alias("f_symbol"),
        F.sqrt(F.col("n_dup_lines") / n).alias("f_lines"),
        F.sqrt(F.col("n_repeat_words") / n).alias("f_repeat"),
    ]


def _distance(center: str, inverse: str) -> Column:
    """Squared Mahalanobis distance as one expression over the feature columns and a group's arrays."""
    d = len(FEATURES)
    diff = [F.col(f) - F.col(center)[i] for i, f in enumerate(FEATURES)]
    total = F.lit(0.0)
    for i in range(d):
        for j in range(d):
            total = total + diff[i] * diff[j] * F.col(inverse)[i * d + j]
    return total


GROUP = ["g", "start"]


def estimate(n: float, sums: np.ndarray, products: np.ndarray, floor: tuple[float, ...]) -> tuple[np.ndarray, np.ndarray, float]:
    """(centre, inverse scatter, logarithm of the scatter's determinant) from a subset's sums.

    A variance below its floor is raised to it, so that a constant statistic cannot make the scatter singular.
    """
    centre = sums / n
    scatter = products / n - np.outer(centre, centre)
    scatter += np.diag(np.maximum(np.square(floor) - np.diag(scatter), 0.0)) + 1e-12 * np.eye(len(sums))
    return centre, np.linalg.inv(scatter), float(np.linalg.slogdet(scatter)[1])


def _estimates(sums: DataFrame, floor: tuple[float, ...]) -> DataFrame:
    """(g, start, center, inverse, logdet) of each subset from its sums; one small row per subset goes through pandas."""
    d = len(FEATURES)

    def run(frames: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for f in frames:
            found = []
            for _, r in f.iterrows():
                q = np.zeros((d, d))
                for i in range(d):
                    for j in range(i, d):
                        q[i, j] = q[j, i] = float(r[f"q_{i}_{j}"])
                found.append(estimate(max(float(r["_n"]), 1.0), np.array([float(r[f"s_{i}"]) for i in range(d)]), q, floor))
            yield pd.DataFrame({"g": f["g"], "start": f["start"], "center": [c.tolist() for c, _, _ in found], "inverse": [v.ravel().tolist() for _, v, _ in found], "logdet": [x for _, _, x in found]})

    return sums.mapInPandas(run, "g string, start int, center array<double>, inverse array<double>, logdet double")


def _sums(rows: DataFrame) -> DataFrame:
    d = len(FEATURES)
    parts = [F.sum(F.lit(1)).alias("_n")]
    parts += [F.sum(FEATURES[i]).alias(f"s_{i}") for i in range(d)]
    parts += [F.sum(F.col(FEATURES[i]) * F.col(FEATURES[j])).alias(f"q_{i}_{j}") for i in range(d) for j in range(i, d)]
    return rows.groupBy(*GROUP).agg(*parts)


def _small(groups: DataFrame, most: int = 100_000) -> DataFrame:
    """A table of few rows per group, broadcast where it has been counted to be small."""
    return F.broadcast(groups) if groups.count() <= most else groups


def _least(estimates: DataFrame) -> DataFrame:
    """Of each group's estimates the one whose scatter has the least determinant."""
    picked = F.min(F.struct("logdet", "start", "center", "inverse")).alias("e")
    return estimates.groupBy("g").agg(picked).select("g", F.col("e.start").alias("start"), "e.center", "e.inverse", "e.logdet")


def mcd(stats: DataFrame, steps: int = 3, share: float = 0.75, floor: tuple[float, ...] = FLOORS, starts: int = 4) -> DataFrame:
    """Minimum-covariance-determinant estimates per group ``g``: (g, _n, center, inverse, scale, logdet).

    ``scale`` makes the median squared distance of the group that of a chi-square law.  ``floor`` has the least standard
    deviations of the statistics, ``starts`` is the number of starts that the first step compares.
    """
    d = len(FEATURES)
    mid = materialise(stats.groupBy("g").agg(F.count(F.lit(1)).alias("_n"), *[F.percentile_approx(f, 0.5, 2000).alias(f"m_{i}") for i, f in enumerate(FEATURES)]), "mcd-middle")
    with_mid = stats.join(_small(mid), "g")
    off = with_mid.groupBy("g").agg(*[F.first(f"m_{i}").alias(f"m_{i}") for i in range(d)], *[F.percentile_approx(F.abs(F.col(f) - F.col(f"m_{i}")), 0.5, 2000).alias(f"a_{i}") for i, f in enumerate(FEATURES)])
    spread = [F.pow(F.greatest(1.4826 * F.col(f"a_{i}"), F.lit(floor[i])), F.lit(-2.0)) for i in range(d)]
    inverse = F.array(*[spread[i] if i == j else F.lit(0.0) for i in range(d) for j in range(d)])
    first = off.select("g", F.lit(0).alias("start"), F.array(*[F.col(f"m_{i}") for i in range(d)]).alias("center"), inverse.alias("inverse"), F.lit(0.0).alias("logdet"))
    drawn = F.filter(F.array(*[F.lit(s) for s in range(1, starts)]), lambda s: F.pmod(F.xxhash64(s, *FEATURES), F.greatest(F.lit(1), F.floor(F.col("_n") / 60))) == 0)
    others = _estimates(_sums(with_mid.select("g", *FEATURES, F.explode(drawn).alias("start"))), floor)
    now = materialise(first.unionByName(others), "mcd-start")
    for k in range(steps):
        at = stats.join(_small(now), "g").withColumn("_d2", _distance("center", "inverse")).drop("center", "inverse", "logdet")
        cut = materialise(at.groupBy(*GROUP).agg(F.percentile_approx("_d2", share, 2000).alias("_cut")), "mcd-cut")
        nxt = _estimates(_sums(at.join(_small(cut), GROUP).where("_d2 <= _cut")), floor)
        nxt = materialise(_least(nxt if k == 0 else nxt.unionByName(now)), f"mcd-{k}")
        discard(now)
        now = nxt
    at = stats.join(_small(now), "g").withColumn("_d2", _distance("center", "inverse"))
    from_median = at.groupBy("g").agg(F.percentile_approx("_d2", 0.5, 2000).alias("_mid"), F.count(F.lit(1)).alias("_all"))
    out = materialise(now.join(from_median, "g").select("g", F.col("_all").alias("_n"), "center", "inverse", (F.greatest("_mid", F.lit(1e-9)) / CHI2_MEDIAN_5).alias("scale"), "logdet"), "mcd")
    discard(now)
    return out


#: Median and 0.9999 quantile of the chi-square law with five degrees of freedom.
CHI2_MEDIAN_5 = 4.351460
CHI2_TAIL_5 = 25.744832


def judge(stats: DataFrame, least: int = 50, cut: float = 4.0, steps: int = 3) -> DataFrame:
    """Adds base_failed, distance (squared, robust), kept to a table with lang, source and the base counts.

    ``cut`` widens the chi-square limit, since ordinary statistics have longer tails than the normal law; a document is
    an outlier only well outside its group.
    """
    rows = stats.withColumns({"base_failed": base_failed()}).select("*", *features())
    judged = rows.where(~F.col("base_failed"))
    level = lambda *c: F.to_json(F.array(*[F.coalesce(F.concat(F.lit("="), F.col(x)), F.lit("null")) for x in c]))
    narrow = judged.select("lang", "source", *FEATURES)
    groups = narrow.select(F.explode(F.array(level("lang", "source"), level("lang"), F.lit("all"))).alias("g"), *FEATURES)
    estimates = mcd(groups, steps).where(F.col("_n") >= least)
    few = estimates.count() <= 100_000
    e = lambda a: estimates.select(F.col("g").alias(f"g_{a}"), F.struct("center", "inverse", "scale").alias(f"e_{a}"))
    keyed = rows.withColumns({"g_a": level("lang", "source"), "g_b": level("lang"), "g_c": F.lit("all")})
    for a in "abc":
        keyed = keyed.join(F.broadcast(e(a)) if few else e(a), f"g_{a}", "left")
    keyed = keyed.withColumn("_e", F.coalesce("e_a", "e_b", "e_c")).withColumns({"center": F.col("_e.center"), "inverse": F.col("_e.inverse")})
    distance = F.when(F.col("_e").isNull(), F.lit(0.0)).otherwise(_distance("center", "inverse") / F.col("_e.scale"))
    out = keyed.withColumn("distance", distance)
    out = out.withColumn("kept", ~F.col("base_failed") & (F.col("distance") <= F.lit(cut * CHI2_TAIL_5)))
    return out.drop("g_a", "g_b", "g_c", "e_a", "e_b", "e_c", "_e", "center", "inverse", *FEATURES)


@tidy
def op7_robust_outliers(spark, sf_dir):
    """Query: base counts and verdict of every document."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    stats = materialise(with_counts(docs, ["doc_id", "lang", "source"]), "quality-stats")
    return judge(stats).select("doc_id", *COUNTS, "base_failed", "kept", "distance")


@staged
def quality_stage(spark, docs, sf_dir):
    """Pipeline stage: documents that the quality rules reject go."""
    names = docs.columns
    keyed = docs.select(F.struct(*names).alias("_row"), "lang", "source")
    stats = materialise(with_counts(keyed, ["_row", "lang", "source"]), "quality-rows")
    return judge(stats).where("kept").select("_row.*")
