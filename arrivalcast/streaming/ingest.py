"""Streaming ingest: a log as files, counted by template and interval as it arrives."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions import templating as T
from ..sources.catalog import shared_folder


def log_stream(spark: SparkSession, folder: str, schema: str = "query_id long, minute long, func string, shape int, sql_text string", per_trigger: int = 1) -> DataFrame:
    """A file stream of log rows with an event time (UTC) made of ``minute``."""
    rows = spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)
    return rows.withColumn("ts", F.timestamp_seconds(F.col("minute") * 60 + 631152000))


def tumbling(rows: DataFrame, minutes: int = 1, delay: str = "1 hour") -> DataFrame:
    """(template_id, start, n) for each interval, emitted once the watermark has passed it."""
    named = rows.withColumn("template_id", F.md5(T.template(F.col("sql_text"))))
    return named.withWatermark("ts", delay).groupBy("template_id", F.window("ts", f"{minutes} minutes")).agg(F.count(F.lit(1)).alias("n")).select("template_id", F.col("window.start").alias("start"), "n")


def sliding(rows: DataFrame, length: str = "60 minutes", step: str = "10 minutes", delay: str = "1 hour") -> DataFrame:
    return rows.withWatermark("ts", delay).groupBy("func", F.window("ts", length, step)).agg(F.count(F.lit(1)).alias("n")).select("func", F.col("window.start").alias("start"), "n")


def session(rows: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    return rows.withWatermark("ts", delay).groupBy("func", F.session_window("ts", gap).alias("w")).agg(F.count(F.lit(1)).alias("n")).select("func", F.col("w.start").alias("start"), "n")


def deduplicated(rows: DataFrame, delay: str = "1 hour") -> DataFrame:
    return rows.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["query_id"])


def drained(stream: DataFrame, mode: str = "append") -> DataFrame:
    """Runs a stream over all files that are there, into a Parquet table that is then read.

    The table and its checkpoint lie in the shared folder.
    """
    spark = stream.sparkSession
    base = f"{shared_folder(spark)}/stream-{uuid.uuid4().hex}"
    schema = stream.schema

    def add(batch: DataFrame, number: int) -> None:
        batch.write.mode("overwrite").parquet(f"{base}/out/batch={number}")

    query = stream.writeStream.outputMode(mode).foreachBatch(add).option("checkpointLocation", f"{base}/state").trigger(availableNow=True).start()
    query.awaitTermination()
    return spark.read.schema(schema).parquet(f"{base}/out").drop("batch")


def reservoir(rows: DataFrame, k: int = 20, seed: int = 42) -> DataFrame:
    """(template_id, seen, sample): a sequential reservoir of query_ids for each template, kept as stream state.

    The state of a template is k ids and a count, whatever its volume.
    """
    import hashlib

    import numpy as np
    import pandas as pd
    from pyspark.sql.streaming.state import GroupStateTimeout

    def drawn(start: int, seen):
        """For each count of statements seen a number below it, by hashing the count (splitmix64)."""
        x = seen.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15) + np.uint64(start)
        x = (x ^ (x >> np.uint64(30))) * np.uint64(0xBF58476D1CE4E5B9)
        x = (x ^ (x >> np.uint64(27))) * np.uint64(0x94D049BB133111EB)
        return (x ^ (x >> np.uint64(31))) % seen.astype(np.uint64)

    def update(key, batches, state):
        seen, held = state.get if state.exists else (0, [])
        held = list(held)
        start = int.from_bytes(hashlib.blake2b(f"{seed}:{key[0]}".encode(), digest_size=8).digest())
        for pdf in batches:
            ids, numbers = pdf["query_id"].to_numpy(), np.arange(seen + 1, seen + 1 + len(pdf))
            at = drawn(start, numbers)
            for i in np.flatnonzero((numbers <= k) | (at < k)):  # the others change nothing
                if len(held) < k:
                    held.append(int(ids[i]))
                else:
                    held[int(at[i])] = int(ids[i])
            seen += len(pdf)
        state.update((seen, held))
        yield pd.DataFrame({"template_id": [key[0]], "seen": [seen], "sample": [held]})

    named = rows.withColumn("template_id", F.md5(T.template(F.col("sql_text")))).select("template_id", "query_id")
    return named.groupBy("template_id").applyInPandasWithState(update, "template_id string, seen long, sample array<long>", "seen long, held array<long>", "update", GroupStateTimeout.NoTimeout)
