"""Mixing sources to target weights by Sainte-Lague apportionment.

The mix is counted in blocks of equally many words.  Three integer decisions are made by the same highest-quotient rule,
each over a small table: how many blocks each source gets, how many of these each shard of the source gives, and, inside
a shard, which stretch of the seeded document order those blocks cover.  Everything is DataFrame code; the only shuffle
of document rows moves ``(doc_id, source, size)``, never a text.

Defined results.  A null text has size 0 and nothing is taken from it.  A null source is a source of its own, last in
order.  Repeated rows are separate rows.  An empty table gives an empty result.  Sources whose texts are all empty have
target 0.  Further input columns are ignored, whatever their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..plans.storage import materialise, staged, tidy

WORD = r"[^\x20\x09-\x0D]+"
WEIGHTS = (3.0, 1.0, 2.0)


def word_count(text: Column) -> Column:
    """Number of words of a text, 0 for null."""
    return F.coalesce(F.regexp_count(text, F.lit(WORD)).cast("long"), F.lit(0).cast("long"))


def apportion(votes: DataFrame, key: list[str], group: list[str], vote: str, seats: str) -> DataFrame:
    """Seats of each ``key`` by highest quotients vote / (2 s + 1) within ``group``; adds the long column ``n_seats``.

    ``seats`` names a column that holds the group's number of seats.  The quotients are not enumerated: rounding
    vote * (seats - n/2) / total gives at most ``seats`` seats, all of which the rule would give, and rounding with
    n/2 seats more gives at least as many.  Only the quotients between (about 2 n in a group of n) are ranked.  Ties go
    to the smaller key.
    """
    over = Window.partitionBy(*group) if group else Window.partitionBy(F.lit(0))
    total, n = F.sum(vote).over(over), F.count(F.lit(1)).over(over)
    share = F.when(total > 0, F.col(vote) / total).otherwise(F.lit(0.0))
    low = F.greatest(F.lit(0.0), F.ceil(share * F.greatest(F.col(seats) - n / 2 - 1e-6, F.lit(0.0)) - 0.5))
    high = F.ceil(share * (F.col(seats) + n / 2 + 1e-6) + 0.5)
    base = votes.withColumn("_low", low.cast("long")).withColumn("_high", F.greatest(high.cast("long"), F.col("_low")))
    base = base.withColumn("_left", F.col(seats) - F.sum("_low").over(over))
    more = base.where("_high > _low").withColumn("_s", F.explode(F.sequence("_low", F.col("_high") - 1)))
    quotient = F.col(vote) / (2 * F.col("_s") + 1)
    ranked = more.withColumn("_rank", F.row_number().over(over.orderBy(quotient.desc(), *key)))
    won = ranked.where("_rank <= _left").groupBy(*group, *[k for k in key if k not in group]).agg(F.count(F.lit(1)).alias("_won"))
    keys = list(dict.fromkeys([*group, *key]))
    same = [F.col(f"b.{k}").eqNullSafe(F.col(f"w.{k}")) for k in keys]
    on = same[0]
    for c in same[1:]:
        on = on & c
    joined = base.alias("b").join(won.alias("w"), on, "left")
    return joined.select(*[F.col(f"b.{c}") for c in votes.columns], (F.col("_low") + F.coalesce("_won", F.lit(0))).cast("long").alias("n_seats"))


def source_targets(sizes: DataFrame, weights: tuple[float, ...] = WEIGHTS, share: float = 1.5, most: float = 2.0) -> DataFrame:
    """Targets of the sources: adds ord and target to the columns of ``sizes``.

    ``sizes`` has one row per source (source, source_size).  Weights repeat over the sources in code point order, null
    last.  The pot is ``share`` times all sizes; no target exceeds ``most`` times its source's size, and what a source
    cannot take is shared out again by weight.  The level of that sharing is found at once: in order of cap per
    weight, the capped sources are a leading run.
    """
    ordered = Window.partitionBy(F.lit(0)).orderBy(F.col("source").asc_nulls_last())
    picks = F.array(*[F.lit(float(w)) for w in weights])
    t = sizes.withColumn("ord", (F.row_number().over(ordered) - 1).cast("long"))
    t = t.withColumn("_w", F.element_at(picks, (F.pmod("ord", F.lit(len(weights))) + 1).cast("int")))
    every = Window.partitionBy(F.lit(0))
    t = t.withColumn("_cap", F.lit(float(most)) * F.col("source_size")).withColumn("_pot", F.lit(float(share)) * F.sum("source_size").over(every))
    level = Window.partitionBy(F.lit(0)).orderBy(F.col("_cap") / F.col("_w"), "ord")
    before, rest = level.rowsBetween(Window.unboundedPreceding, -1), level.rowsBetween(0, Window.unboundedFollowing)
    t = t.withColumn("_spent", F.coalesce(F.sum("_cap").over(before), F.lit(0.0))).withColumn("_rest_w", F.sum("_w").over(rest))
    t = t.withColumn("_level", (F.col("_pot") - F.col("_spent")) / F.col("_rest_w"))
    t = t.withColumn("_open", F.col("_cap") > F.col("_w") * F.col("_level")).withColumn("_k", F.row_number().over(level))
    # the first source in that order that stays below its cap sets the level of all that follow
    t = t.withColumn("_final", F.min(F.when(F.col("_open"), F.struct("_k", F.col("_level").alias("level")))).over(every)["level"])
    target = F.when(F.col("_final").isNull(), F.col("_cap")).otherwise(F.least(F.col("_cap"), F.col("_w") * F.col("_final")))
    return t.select(*sizes.columns, "ord", target.alias("target"))


def _row_hash(seed: int) -> Column:
    return F.xxhash64(F.lit(seed), "doc_id", "text")


def mix(
    docs: DataFrame,
    weights: tuple[float, ...] = WEIGHTS,
    share: float = 1.5,
    most: float = 2.0,
    block_words: int = 64,
    shard_words: int = 2_000_000,
    seed: int = 17,
    shard_rows: int = 50_000,
) -> DataFrame:
    """Per document: doc_id, source, size, source_size, target, taken, quota (blocks of its shard), passes, row_hash.

    A shard holds about ``shard_words`` words or ``shard_rows`` documents of one source, whichever is reached first, so a
    source with a third of all rows has a third of the shards, and one with many empty texts has no large shard either.
    Within a shard the documents stand in an order given by a seeded hash.  The shard's quota of
    ``block_words``-word blocks is read off that order from its start, again from the start when its end is passed;
    since a target is at most ``most`` times its source's size no document is taken more often than that.
    """
    # texts are read once; all that follows reads this narrow table
    rows = materialise(docs.select(F.col("doc_id"), F.col("source"), word_count(F.col("text")).alias("size"), _row_hash(seed).alias("_h")), "mix-sizes")
    per_source = rows.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("n_rows"))
    targets = source_targets(per_source, weights, share, most)
    # whole blocks: the remainder of the pot (less than a block per source) is given up
    targets = targets.withColumn("_blocks", F.floor(F.sum("target").over(Window.partitionBy(F.lit(0))) / block_words).cast("long"))
    # apportioning reads its votes twice: small tables are written first, or each step would double the plan that the driver holds
    targets = apportion(materialise(targets, "mix-targets"), ["ord"], [], "target", "_blocks").withColumnRenamed("n_seats", "source_blocks")
    targets = targets.withColumn("_shards", F.greatest(F.lit(1), F.ceil(F.col("source_size") / shard_words), F.ceil(F.col("n_rows") / shard_rows)).cast("long"))
    targets = materialise(targets, "mix-sources")
    placed = (
        rows.alias("r")
        .join(targets.alias("t"), F.col("r.source").eqNullSafe(F.col("t.source")))
        .select("r.doc_id", "r.source", "r.size", "r._h", "t.ord", "t.source_size", "t.target", "t.source_blocks", F.pmod("r._h", F.col("t._shards")).alias("shard"))
    )
    per_shard = placed.groupBy("ord", "shard").agg(F.sum("size").alias("shard_size"), F.first("source_blocks").alias("source_blocks"))
    quotas = apportion(materialise(per_shard, "mix-shards"), ["shard"], ["ord"], "shard_size", "source_blocks")
    quotas = materialise(quotas.select("ord", "shard", "shard_size", F.col("n_seats").alias("quota")), "mix-quotas")
    joined = placed.join(quotas, ["ord", "shard"])
    order = Window.partitionBy("ord", "shard").orderBy(F.col("_h"), F.col("doc_id"), F.col("size"))
    start = F.coalesce(F.sum("size").over(order.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)).cast("long")
    # words wanted of the shard, never above its cap, so that rounding cannot ask a third pass of a document
    wanted = F.least(F.col("quota") * block_words, F.floor(F.lit(float(most)) * F.col("shard_size")).cast("long"))
    whole = F.when(F.col("shard_size") > 0, F.floor(wanted / F.col("shard_size"))).otherwise(F.lit(0)).cast("long")
    left = wanted - whole * F.col("shard_size")
    part = F.greatest(F.lit(0), F.least(F.col("size"), left - F.col("_start"))).cast("long")
    out = joined.withColumn("_start", start).withColumn("passes", whole).withColumn("taken", F.col("size") * F.col("passes") + part)
    return out.select("doc_id", "source", "size", "source_size", F.col("target").cast("double").alias("target"), "taken", "quota", "passes", F.col("_h").alias("row_hash"))


@tidy
def op4_source_mix(spark, sf_dir):
    """Query: the mix over all documents."""
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet")
    return mix(docs).select("doc_id", "size", "source_size", "target", "taken")


def mixed(docs: DataFrame, seed: int = 17, **options) -> DataFrame:
    """The documents of the mix: each as often as it is taken; the one at a quota's end only with its first words."""
    same = Window.partitionBy("row_hash").orderBy("doc_id")
    decided = mix(docs, seed=seed, **options).select("row_hash", "size", "taken", "passes", F.row_number().over(same.orderBy("doc_id", "taken")).alias("copy"))
    rows = docs.select(F.struct(*[F.col(c) for c in docs.columns]).alias("_row"), _row_hash(seed).alias("row_hash"), "doc_id").withColumn("copy", F.row_number().over(same)).drop("doc_id")
    joined = rows.join(decided, ["row_hash", "copy"])
    part = F.col("taken") - F.col("passes") * F.col("size")
    takes = F.concat(F.array_repeat(F.col("size"), F.col("passes").cast("int")), F.when(part > 0, F.array(part)).otherwise(F.array().cast("array<bigint>")))
    each = joined.where("taken > 0").withColumn("_words", F.explode(takes))
    # found one by one: a counted group in one pattern would recurse once a word
    found = F.regexp_extract_all("_row.text", F.lit(r"[\x20\x09-\x0D]*" + WORD), 0)
    beginning = F.array_join(F.slice(found, F.lit(1), F.col("_words").cast("int")), "")
    text = F.when(F.col("_words") < F.col("size"), beginning).otherwise(F.col("_row.text"))
    out = each.withColumn("_row", F.col("_row").withField("text", text))
    if "n_chars" in docs.columns:
        out = out.withColumn("_row", F.when(F.col("_words") < F.col("size"), F.col("_row").withField("n_chars", F.length("_row.text").cast(docs.schema["n_chars"].dataType))).otherwise(F.col("_row")))
    return out.select("_row.*")


@staged
def mixing_stage(spark, docs, sf_dir):
    """Pipeline stage: the documents of the mix."""
    return mixed(docs)
