"""Mixing sources to target weights by Sainte-Laguë apportionment.

Sources get a share of all words by weight, at most `repeats` times their own
size; what a source cannot take is reshared by weight. Blocks of `block_words`
words are then seats: they go to the sources by the highest quotients
v / (2 s + 1), and within a source to its shards in the same way. A shard fills
its seats from its documents in a seeded order, whole rounds first.

Sizes are counts of words between ASCII white space; null and empty texts have
size 0 and are taken 0 times. A null source is a source of its own, the last.
Repeated rows are rows of their own. Quotient ties go to the smaller source by
code point (or shard number). No rows give no rows.

All of it is DataFrame functions: sizes are summed before any shuffle, a
source is cut into shards of about `shard_rows` documents, so a hot source is
many windows, and only windows over the source table have one partition.
"""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from depviews.llm.common import private, public, staged, table

SPACE = r" \t\n\x0B\f\r"


def word_count(text):
    """Number of runs between white space; null is 0."""
    bare = F.btrim(F.coalesce(text, F.lit("")), F.lit(" \t\n\x0b\x0c\r"))
    return F.when(bare == "", F.lit(0)).otherwise(F.size(F.split(bare, f"[{SPACE}]+", -1))).cast("long")


def source_targets(sized: DataFrame, weights: tuple[int, ...] = (1, 2, 3), repeats: int = 3) -> DataFrame:
    """One row a source: rank, weight, size, docs, target. Expects columns source and size.

    The reshared targets are min(cap, level * weight) at the level where they sum
    to all words: with sources in order of cap / weight, those before the level
    are capped, so running sums find it without iterating.
    """
    per = sized.groupBy("source").agg(F.sum("size").alias("source_size"), F.count(F.lit(1)).alias("docs"))
    rank = F.row_number().over(Window.orderBy(F.col("source").asc_nulls_last())) - 1
    weight = F.element_at(F.array(*[F.lit(float(w)) for w in weights]), (F.col("rank") % len(weights) + 1).cast("int"))
    per = per.withColumn("rank", rank).withColumn("weight", weight)
    per = per.withColumn("cap", (F.col("source_size") * repeats).cast("double")).withColumn("ratio", F.col("cap") / F.col("weight"))
    every, up = Window.partitionBy(), Window.orderBy("ratio", "rank").rowsBetween(Window.unboundedPreceding, -1)
    per = per.withColumns({"total": F.sum("source_size").over(every).cast("double"), "below_cap": F.coalesce(F.sum("cap").over(up), F.lit(0.0)), "below_weight": F.coalesce(F.sum("weight").over(up), F.lit(0.0)), "all_weight": F.sum("weight").over(every)})
    per = per.withColumn("level", (F.col("total") - F.col("below_cap")) / (F.col("all_weight") - F.col("below_weight")))
    open_level = F.min(F.when(F.col("ratio") >= F.col("level"), F.struct("ratio", "rank", "level"))).over(every)["level"]
    target = F.least(F.col("cap"), F.coalesce(open_level, F.lit(float("inf"))) * F.col("weight"))
    return per.withColumn("target", target).select("source", "rank", "weight", "source_size", "docs", "target")


def apportion(votes: DataFrame, group: list[str], key: str, vote: str, seats: str) -> DataFrame:
    """Adds `won`: the seats of each row of a group by Sainte-Laguë's highest quotients.

    The divisor that shares S seats among n rows differs from votes / S by a factor
    within n / 2S of 1, so a row's seats lie within share * n / 2 + 1 of its exact
    quota. Only quotients in that reach are ranked: about n + 4 n rows, for any S.
    """
    every = Window.partitionBy(*group)
    v = votes.withColumns({"_sum": F.sum(vote).over(every).cast("double"), "_n": F.count(F.lit(1)).over(every)})
    share = F.when(F.col("_sum") > 0, F.col(vote) / F.col("_sum")).otherwise(F.lit(0.0))
    v = v.withColumn("_share", share).withColumn("_reach", F.ceil(F.col("_share") * F.col("_n") / 2) + 2)
    v = v.withColumn("_sure", F.greatest(F.lit(0), F.floor(F.col("_share") * F.col(seats)) - F.col("_reach")).cast("long"))
    v = v.withColumn("_left", F.col(seats) - F.sum("_sure").over(every))
    q = v.where(F.col(vote) > 0).withColumn("_step", F.explode(F.sequence(F.lit(0).cast("long"), 2 * F.col("_reach") + 2)))
    q = q.withColumn("_quotient", F.col(vote) / (2 * (F.col("_sure") + F.col("_step")) + 1))
    order = Window.partitionBy(*group).orderBy(F.col("_quotient").desc(), F.col(key), "_step")
    more = q.withColumn("_place", F.row_number().over(order)).where(F.col("_place") <= F.col("_left"))
    more = more.groupBy(*[F.col(c).alias(f"_{c}") for c in (*group, key)]).agg(F.count(F.lit(1)).alias("_more"))
    on = [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in (*group, key)]
    out = v.join(more, on, "left").withColumn("won", F.col("_sure") + F.coalesce("_more", F.lit(0)))
    return out.select(*votes.columns, "won")


def mix(docs: DataFrame, keep: list[str], weights: tuple[int, ...] = (1, 2, 3), repeats: int = 3, block_words: int = 4, shard_rows: int = 5_000, seed: int = 7) -> DataFrame:
    """The kept columns with size, source_size, target and taken (words the mix takes, repeats counted); own columns of these names give way."""
    own, (doc_id, source, text, *kept) = private(docs, "doc_id", "source", "text", *keep)
    kept = [F.col(c).alias(f"k{i}") for i, c in enumerate(kept)]
    rows = own.select(*kept, F.col(doc_id).alias("id"), F.col(source).cast("string").alias("source"), word_count(F.col(text)).alias("size"))
    if "text" not in keep:  # few bytes a row: count words once
        rows = staged(rows, "sizes")
    targets = source_targets(rows.select("source", "size"), weights, repeats)
    total = F.sum("target").over(Window.partitionBy())
    seats = apportion(targets.withColumn("seats", F.round(total / block_words).cast("long")).withColumn("all", F.lit(0)), ["all"], "rank", "target", "seats")
    seats = seats.withColumnRenamed("won", "source_seats").withColumn("shards", F.ceil(F.col("docs") / shard_rows).cast("int"))
    seats = seats.select(F.col("source").alias("s"), "rank", "source_size", "target", "source_seats", "shards")
    # The source table has a row a source; the optimizer broadcasts it only if small.
    at = rows.join(seats, F.col("source").eqNullSafe(F.col("s")), "left").drop("s", "source")
    at = at.withColumn("ticket", F.xxhash64("id", F.lit(seed))).withColumn("shard", F.pmod(F.xxhash64("ticket"), F.col("shards")))
    shards = at.groupBy("rank", "shard").agg(F.sum("size").alias("shard_size"), F.first("source_seats").alias("source_seats"))
    shards = apportion(shards, ["rank"], "shard", "shard_size", "source_seats")
    quota = F.least(F.col("won") * block_words, F.col("shard_size") * repeats)
    shards = shards.select(F.col("rank").alias("r"), F.col("shard").alias("h"), "shard_size", quota.alias("quota"))
    at = at.join(shards, (F.col("rank") == F.col("r")) & (F.col("shard") == F.col("h")), "left")
    before = F.coalesce(F.sum("size").over(Window.partitionBy("rank", "shard").orderBy("ticket", "id", "size").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    rounds = F.when(F.col("shard_size") > 0, F.expr("quota div shard_size")).otherwise(F.lit(0))
    rest = F.col("quota") - rounds * F.col("shard_size")
    taken = rounds * F.col("size") + F.least(F.col("size"), F.greatest(F.lit(0), rest - before))
    at = at.withColumn("taken", taken.cast("long"))
    return public(at.withColumnsRenamed({f"k{i}": f"c{i}" for i in range(len(keep))}), keep, "size", "source_size", "target", "taken")


def op5(spark, sf_dir: str) -> DataFrame:
    """Every document with its size, its source's size and target, and the words the mix takes of it."""
    return mix(table(spark, sf_dir, "documents"), ["doc_id"])
