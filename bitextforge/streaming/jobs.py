"""Streams: cleaning of arriving pairs, bounded deduplication, pool scoring, early stopping, event windows, joins, idempotent sink."""

from __future__ import annotations

from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StatefulProcessor, StatefulProcessorHandle, StreamingQuery

from ..operators import clean
from ..schema import DEFAULTS


def read_files(spark: SparkSession, path: str, like: DataFrame, per_trigger: int = 1) -> DataFrame:
    return spark.readStream.schema(like.schema).option("maxFilesPerTrigger", per_trigger).parquet(path)


def clean_stream(bt: DataFrame, rules=None) -> DataFrame:
    """The batch rule columns on arriving pairs; deduplication is another step."""
    return clean.flag(bt, rules or clean.shallow_rules()).where(F.size("fired") == 0).drop("fired")


def dedup_stream(events: DataFrame, key: str, time: str = "ts", within: str = "1 hour") -> DataFrame:
    """First arrival of each key; state is dropped past the watermark."""
    return events.withWatermark(time, within).dropDuplicatesWithinWatermark([key])


def score_stream(seg: DataFrame, translator_like, col: str, out: str, threshold: float) -> DataFrame:
    """Stateless scoring by a broadcast object with ``score(texts)``; rows at or under the last batch's threshold pass."""
    shared = seg.sparkSession.sparkContext.broadcast(translator_like)

    @F.pandas_udf("double")
    def run(texts: pd.Series) -> pd.Series:
        return pd.Series(shared.value.score(list(texts)), dtype=float)

    return seg.withColumn(out, run(F.col(col))).where(F.col(out) <= threshold)


class EarlyStop(StatefulProcessor):
    """Per run: best perplexity, step of its last improvement, checkpoints seen; emits the stop once."""

    def __init__(self, patience: int = DEFAULTS.patience):
        self.patience = patience

    def init(self, handle: StatefulProcessorHandle) -> None:
        self.state = handle.getValueState("best", "best double, imp int, step int, stopped boolean")

    def handleInputRows(self, key, rows: Iterator[pd.DataFrame], timerValues) -> Iterator[pd.DataFrame]:
        best, imp, step, stopped = self.state.get() if self.state.exists() else (float("inf"), 0, 0, False)
        pdf = pd.concat(list(rows)).sort_values(["ts", "event_id"])
        out = []
        for ppl in pdf["ppl"]:
            step += 1
            if stopped:
                continue
            if ppl < best:
                best, imp = float(ppl), step
            elif step - imp >= self.patience:
                stopped = True
                out.append((key[0], step, imp, best))
        self.state.update((best, imp, step, stopped))
        yield pd.DataFrame(out, columns=["run_id", "stop_step", "best_step", "best_ppl"])

    def close(self) -> None:
        pass


def early_stop_stream(log: DataFrame, patience: int = DEFAULTS.patience) -> DataFrame:
    """(run_id, stop_step, best_step, best_ppl) as runs stop; checkpoints of a run must arrive in order over batches."""
    return log.groupBy("run_id").transformWithStateInPandas(EarlyStop(patience), "run_id bigint, stop_step int, best_step int, best_ppl double", "Append", "None")


def windows(events: DataFrame, kind: str, late: str = "10 minutes", time: str = "ts") -> DataFrame:
    """Counts and means per event type in tumbling, sliding or session windows; batch and stream alike."""
    e = events.withWatermark(time, late) if events.isStreaming else events
    w = {"tumbling": F.window(time, "1 hour"), "sliding": F.window(time, "1 hour", "30 minutes"), "session": F.session_window(time, "15 minutes")}[kind]
    keys = ["event_type"] + (["user_id"] if kind == "session" else [])
    g = e.groupBy(w.alias("w"), *keys).agg(F.count("*").alias("n"), F.avg("value").alias("mean_value"))
    return g.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), *keys, "n", "mean_value")


def join_static(stream: DataFrame, table: DataFrame, on: str) -> DataFrame:
    return stream.join(table, on, "left")


def join_events(a: DataFrame, b: DataFrame, late: str = "1 hour", bound: str = "1 hour") -> DataFrame:
    """Stream-stream interval join: b of the same user within ``bound`` after a."""
    x = a.withWatermark("ts", late).select(F.col("user_id"), F.col("ts").alias("ts_a"), F.col("event_id").alias("id_a"))
    y = b.withWatermark("ts", late).select(F.col("user_id").alias("user_b"), F.col("ts").alias("ts_b"), F.col("event_id").alias("id_b"))
    return x.join(y, F.expr(f"user_id = user_b and ts_b >= ts_a and ts_b <= ts_a + interval {bound}"))


def idempotent_sink(df: DataFrame, path: str, checkpoint: str, available_now: bool = True) -> StreamingQuery:
    """Each micro-batch overwrites its own partition, so a replayed batch leaves one copy."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch_id={batch_id}")

    w = df.writeStream.foreachBatch(write).option("checkpointLocation", checkpoint)
    return (w.trigger(availableNow=True) if available_now else w).start()
