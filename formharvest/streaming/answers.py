"""Answers as a stream: the recurring-core detector with keyed state, windows over event time, joins and learning."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor

OUT = "form_id long, seq long, core_hash string, by_hash boolean"


def source(spark: SparkSession, folder: str, schema, per_trigger: int = 1) -> DataFrame:
    """A file stream; event time must be TIMESTAMP, which watermarks need."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", per_trigger).parquet(folder)


def answers_of(events: DataFrame) -> DataFrame:
    """events as answers: user as form, type as page body, ts as arrival."""
    return events.select(F.col("user_id").alias("form_id"), F.col("event_id").alias("seq"), F.md5("event_type").alias("core_hash"), F.col("event_type"), F.col("ts").cast("timestamp").alias("received_at"))


class RecurringCore(StatefulProcessor):
    """Per form a map core -> times seen, counted up to threshold + 1 and no further; verdicts use the count before."""

    def __init__(self, threshold: int, ttl_ms: int | None = None) -> None:
        self.threshold, self.ttl = threshold, ttl_ms

    def init(self, handle) -> None:
        self.seen = handle.getMapState("seen", "core string", "n long", self.ttl)

    def handleInputRows(self, key, rows, timers):
        pdf = pd.concat(list(rows)).sort_values("seq")
        known, seen, flags = self.seen.exists(), {}, []
        for core in pdf["core_hash"]:
            if core not in seen:  # the state is asked once for a core, and written once
                seen[core] = [self.seen.getValue((core,))[0] if known and self.seen.containsKey((core,)) else 0, 0]
            before, more = seen[core]
            flags.append(before + more > self.threshold)
            seen[core][1] = more + 1
        for core, (before, more) in seen.items():
            if before <= self.threshold:
                self.seen.updateValue((core,), (min(before + more, self.threshold + 1),))
        yield pd.DataFrame({"form_id": key[0], "seq": pdf["seq"], "core_hash": pdf["core_hash"], "by_hash": flags})

    def close(self) -> None:
        pass


def error_hashes(stream: DataFrame, threshold: int = 5, ttl_ms: int | None = None) -> DataFrame:
    """Needs the RocksDB state store, set by the caller for the session that runs the query."""
    return stream.groupBy("form_id").transformWithStateInPandas(statefulProcessor=RecurringCore(threshold, ttl_ms), outputStructType=OUT, outputMode="Append", timeMode="None" if ttl_ms is None else "ProcessingTime")


def efficiency(stream: DataFrame, window: str = "1 hour", slide: str | None = None, late: str = "10 minutes") -> DataFrame:
    """Submissions and successes in tumbling or sliding windows of arrival."""
    w = F.window("received_at", window, slide) if slide else F.window("received_at", window)
    return stream.withWatermark("received_at", late).groupBy(w.alias("w")).agg(F.count(F.lit(1)).alias("n_total"), F.count_if(F.col("event_type") != "error").alias("n_success")).select(F.col("w.start").alias("start"), "n_total", "n_success")


def sessions(stream: DataFrame, gap: str = "30 minutes", late: str = "10 minutes") -> DataFrame:
    s = stream.withWatermark("received_at", late).groupBy("form_id", F.session_window("received_at", gap).alias("s")).agg(F.count(F.lit(1)).alias("n"))
    return s.select("form_id", F.col("s.start").alias("start"), "n")


def dedup(stream: DataFrame, late: str = "10 minutes") -> DataFrame:
    return stream.withWatermark("received_at", late).dropDuplicatesWithinWatermark(["seq"])


def with_static(stream: DataFrame, forms: DataFrame) -> DataFrame:
    return stream.join(forms, "form_id")


def matched(submissions: DataFrame, responses: DataFrame, within: str = "1 hour", late: str = "10 minutes") -> DataFrame:
    """Each answer with its submission: a join of two streams bounded in time on both sides."""
    s = submissions.withWatermark("sent_at", late).select(F.col("seq").alias("s_seq"), "sent_at")
    r = responses.withWatermark("received_at", late)
    return r.join(s, F.expr(f"seq = s_seq AND received_at >= sent_at AND received_at <= sent_at + interval {within}"))


def late_phrases(stream: DataFrame, phrases, late: str = "10 minutes") -> DataFrame:
    """Phrase verdicts need no state, so late answers get them too."""
    return stream.withColumn("by_phrase", F.col("event_type").rlike("|".join(phrases)))


def learn_batches(stream: DataFrame, commit, checkpoint: str):
    """Each micro-batch of (set_id, value_norm, weight) goes to `commit(batch, n)`, which merges by the larger grade."""
    return stream.writeStream.foreachBatch(commit).option("checkpointLocation", checkpoint)
