"""Streams: windowed symbol counts, replayed documents, growing indexes, and running ranks kept as state."""

from __future__ import annotations

import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from symrank.operators.index import SHARD_SCHEMA, Index, IndexSpec
from symrank.session import shared_dir


def drain(stream: DataFrame, mode: str = "append", processing: bool = False) -> DataFrame:
    """Runs a stream over all that is there and returns what it gave: in complete mode the last result, else all rows.

    Each micro-batch is a folder of the shared directory, so nothing is gathered on the driver and a replayed batch
    replaces itself. The trigger takes what is available and ends, or runs by processing time until all is done.
    """
    spark = stream.sparkSession
    path = f"{shared_dir(spark)}/drain-{uuid.uuid4().hex}"
    last = [-1]

    def add(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/out/batch={batch_id}")
        last[0] = batch_id

    writer = stream.writeStream.foreachBatch(add).outputMode(mode).option("checkpointLocation", f"{path}/checkpoint")
    q = (writer.trigger(processingTime="0 seconds") if processing else writer.trigger(availableNow=True)).start()
    if processing:
        q.processAllAvailable()
        q.stop()
    q.awaitTermination()
    if last[0] < 0:
        return spark.createDataFrame([], stream.schema)
    reader = spark.read.schema(stream.schema)
    return reader.parquet(f"{path}/out/batch={last[0]}") if mode == "complete" else reader.option("recursiveFileLookup", "true").parquet(f"{path}/out")


def deltas(events: DataFrame, size: str = "1 hour") -> DataFrame:
    """(start, event_type, n): counts of the windows that each micro-batch touches, to be added up. What comes late is one more
    correction instead of being dropped, and no state is kept."""
    spark = events.sparkSession
    path = f"{shared_dir(spark)}/deltas-{uuid.uuid4().hex}"

    def add(batch: DataFrame, batch_id: int) -> None:
        part = batch.groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n"))
        part.select(F.col("window.start").alias("start"), "event_type", "n").write.mode("overwrite").parquet(f"{path}/out/batch={batch_id}")

    events.writeStream.foreachBatch(add).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    found = spark.read.schema("start timestamp, event_type string, n long").option("recursiveFileLookup", "true").parquet(f"{path}/out")
    return found.groupBy("start", "event_type").agg(F.sum("n").alias("n"))


def tumbling(events: DataFrame, size: str = "1 hour", late: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sliding(events: DataFrame, size: str = "1 hour", step: str = "30 minutes", late: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.window("ts", size, step), "event_type").agg(F.count("*").alias("n")).select(F.col("window.start").alias("start"), "event_type", "n")


def sessions(events: DataFrame, gap: str = "10 minutes", late: str = "30 minutes") -> DataFrame:
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "event_type").agg(F.count("*").alias("n")).select(F.col("session_window.start").alias("start"), "event_type", "n")


def replayed(events: DataFrame, late: str = "30 minutes") -> DataFrame:
    """Without repeats of an event id that come within the watermark."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])


def named(events: DataFrame, names: DataFrame) -> DataFrame:
    """Stream-static join: events of listed types with what the list says of them."""
    return events.join(F.broadcast(names), "event_type")


def followed(first: DataFrame, second: DataFrame, within: str = "10 minutes", late: str = "30 minutes") -> DataFrame:
    """Stream-stream join: pairs of a user's events where the second comes at most so much later."""
    a = first.select(F.col("user_id").alias("user_a"), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a")).withWatermark("ts_a", late)
    b = second.select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b")).withWatermark("ts_b", late)
    return a.join(b, F.expr(f"user_a = user_b and ts_b > ts_a and ts_b <= ts_a + interval {within}")).select("id_a", "id_b")


#: Minutes of a part of a running bit string: 64 words.
STATE_BITS = 12


def running_bits(events: DataFrame) -> DataFrame:
    """(event_type, part, n, words, last_minute): each type's bit string of minutes grows as words in state, a part of 64 words
    by itself, so a trigger rewrites only parts that it meets. A part's last row tells its members, its words in use and its
    latest minute; see whole_bits."""

    def step(key, batches: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        words = dict(zip(*state.get)) if state.exists else {}
        for b in batches:
            for x in b["minute"].tolist():
                words[x >> 6] = words.get(x >> 6, 0) | 1 << (x & 63)
        places = sorted(words)
        signed = lambda w: w - (1 << 64) if w >> 63 else w
        state.update((places, [signed(words[p] & (1 << 64) - 1) for p in places]))
        counts = [bin(words[p] & (1 << 64) - 1).count("1") for p in places]
        top = places[-1] * 64 + (words[places[-1]] & (1 << 64) - 1).bit_length() - 1
        yield pd.DataFrame({"event_type": [key[0]], "part": [key[1]], "n": [int(np.sum(counts))], "words": [len(places)], "last_minute": [top]})

    minutes = events.select("event_type", F.expr("unix_micros(ts) div 60000000").alias("minute")).withColumn("part", F.shiftright("minute", STATE_BITS))
    return minutes.groupBy("event_type", "part").applyInPandasWithState(step, "event_type string, part long, n long, words long, last_minute long", "places array<long>, words array<long>", "update", GroupStateTimeout.NoTimeout)


def whole_bits(rows: DataFrame) -> DataFrame:
    """(event_type, n, words, last_minute) from the rows that running_bits gave so far; a part's numbers only grow."""
    last = rows.groupBy("event_type", "part").agg(F.max("n").alias("n"), F.max("words").alias("words"), F.max("last_minute").alias("last_minute"))
    return last.groupBy("event_type").agg(F.sum("n").alias("n"), F.sum("words").alias("words"), F.max("last_minute").alias("last_minute"))


def grow_index(docs: DataFrame, path: str, spec: IndexSpec | None = None) -> None:
    """Appends each micro-batch of documents (doc_id, text) as shards of its own, one folder per batch; a batch that is
    replayed overwrites its folder, so nothing is counted twice."""
    spec = spec or IndexSpec()

    def add(batch: DataFrame, batch_id: int) -> None:
        if not batch.isEmpty():
            Index.build(batch, spec).shards.write.mode("overwrite").parquet(f"{path}/shards/batch={batch_id}")

    q = docs.writeStream.foreachBatch(add).option("checkpointLocation", f"{path}/checkpoint").trigger(availableNow=True).start()
    q.awaitTermination()


def grown(spark: SparkSession, path: str, spec: IndexSpec | None = None) -> Index:
    """The index over all batches written so far."""
    return Index(spec or IndexSpec(), spark.read.schema(SHARD_SCHEMA).parquet(f"{path}/shards").select([c.split()[0] for c in SHARD_SCHEMA.split(", ")]))


def compact(spark: SparkSession, docs: DataFrame, path: str, into: str, spec: IndexSpec | None = None) -> Index:
    """One index over the documents of all batches, in place of many small shards."""
    return Index.build(docs, spec or IndexSpec()).save(into)


def count_stream(docs: DataFrame, batch: list[str]) -> DataFrame:
    """(pattern, n) of documents as they come, by scanning: what no index holds yet."""
    from symrank.functions.columns import count_occurrences

    found = docs.select(F.explode(F.array(*[F.struct(F.lit(p).alias("pattern"), count_occurrences("text", p).alias("n")) for p in batch])).alias("x")).select("x.*")
    return found.groupBy("pattern").agg(F.sum("n").alias("n"))
