"""Exact dedup with a heavy-hitter split.

A Misra-Gries summary finds the digests that hold more than a fixed share of all rows. Their winners are
verified by an exact, map-side combined aggregate and broadcast (the summary's size bounds them), so rows of
frequent digests never meet in a task. All other digests hold few rows each and take the ordinary shuffle.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import ascii_lower, durable

#: Counters of a summary: digests with more than rows / COUNTERS rows are sure to be found.
COUNTERS = 1024
#: Digests of several rows are broadcast up to this many, each with its winner: some 100 bytes.
BROADCAST_ROWS = 300_000


def misra_gries(pairs, counters: int) -> dict:
    """Summary of (key, weight) pairs with at most `counters` keys; each count is short by at most total / (counters + 1)."""
    held: dict = {}
    for key, weight in pairs:
        held[key] = held.get(key, 0) + weight
        if len(held) > 2 * counters:
            held = shrink(held, counters)
    return shrink(held, counters)


def shrink(held: dict, counters: int) -> dict:
    if len(held) <= counters:
        return held
    cut = int(np.partition(np.fromiter(held.values(), np.int64), -counters - 1)[-counters - 1])
    return {k: c - cut for k, c in held.items() if c > cut}


def summaries(counters: int):
    def run(batches):
        def pairs():
            for b in batches:
                keys = b.column(0).dictionary_encode()
                yield from zip(keys.dictionary.to_pylist(), np.bincount(keys.indices.to_numpy(), minlength=len(keys.dictionary)).tolist())

        held = misra_gries(pairs(), counters)
        yield pa.record_batch([pa.array(list(held), pa.binary()), pa.array(list(held.values()), pa.int64())], ["digest", "weight"])

    return run


def heavy_candidates(digests: DataFrame, counters: int) -> DataFrame:
    """At most `counters` digests that include each one with more than rows / counters rows."""
    merged = digests.mapInArrow(summaries(counters), "digest binary, weight long").groupBy("digest").agg(F.sum("weight").alias("weight"))
    # counters + 1 rows at most; the smallest of so many is what Misra-Gries takes off each counter
    top = merged.orderBy(F.desc("weight"), "digest").limit(counters + 1)
    held = [(bytes(r.digest), r.weight) for r in top.collect()]
    floor = held[-1][1] if len(held) > counters else 0
    return digests.sparkSession.createDataFrame([(d,) for d, n in held if n > floor], "digest binary")


def exact_duplicates(spark: SparkSession, docs: DataFrame, *, id_col: str = "doc_id", text_col: str = "text", counters: int = COUNTERS) -> DataFrame:
    """One row per document: (doc_id, keep_id, group_size, kept, text_sha256).

    Texts are equal when identical after lower-casing A-Z only; null counts as empty. Of equal texts the
    largest id stays. Rows that repeat an id and text count in group_size and exactly one of them is kept; a
    null id stays only in a group without other ids. Extra columns are ignored; an empty table gives no rows.
    """
    text = ascii_lower(F.coalesce(F.col(text_col), F.lit("")))
    digests = docs.select(F.col(id_col).alias("id"), F.unhex(F.sha2(text.cast("binary"), 256)).alias("digest"))
    # written with a number for each row, so that of repeated rows one can be told
    rows = durable(spark, digests.withColumn("row", F.monotonically_increasing_id()), "digests")
    best = F.max(F.struct(F.col("id").isNotNull().alias("has_id"), "id", "row")).alias("best")
    candidates = heavy_candidates(rows.select("digest"), counters)
    # verified winners: exact counts of at most `counters` digests
    winners = durable(spark, rows.join(F.broadcast(candidates), "digest").groupBy("digest").agg(best, F.count("*").alias("group_size")), "winners")
    # of the other digests those with more than one row, added up where they are read
    others = rows.join(F.broadcast(winners.select("digest")), "digest", "left_anti").groupBy("digest").agg(best, F.count("*").alias("group_size")).where("group_size > 1")
    others = durable(spark, others, "others")
    if others.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS:
        tagged = rows.join(F.broadcast(winners.unionByName(others)), "digest", "left")
    else:
        hot = rows.join(F.broadcast(winners), "digest")
        cold = rows.join(F.broadcast(winners.select("digest")), "digest", "left_anti")
        tagged = hot.unionByName(cold.join(others, "digest", "left"))
    alone = F.col("best").isNull()
    return tagged.select(
        F.col("id").alias(id_col),
        F.when(alone, F.col("id")).otherwise(F.col("best.id")).alias("keep_id"),
        F.coalesce("group_size", F.lit(1).cast("long")).alias("group_size"),
        (alone | (F.col("row") == F.col("best.row"))).alias("kept"),
        F.lower(F.hex("digest")).alias("text_sha256"),
    )
