"""Training control on checkpoint logs: stop after a number of checkpoints without better perplexity, best checkpoint by BLEU."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..schema import DEFAULTS


def stop_point(log: DataFrame, patience: int = DEFAULTS.patience) -> DataFrame:
    """(run_id, stop_step, stopped, best_step, best_ppl): the first step ``patience`` steps after the last strict improvement."""
    w = Window.partitionBy("run_id").orderBy("step")
    past = w.rowsBetween(Window.unboundedPreceding, -1)
    so_far = w.rowsBetween(Window.unboundedPreceding, 0)
    better = log.withColumn("better", F.coalesce(F.col("ppl") < F.min("ppl").over(past), F.lit(True)))
    last = better.withColumn("imp", F.max(F.when(F.col("better"), F.col("step"))).over(so_far))
    stop = last.groupBy("run_id").agg(F.min(F.when(F.col("step") - F.col("imp") >= patience, F.col("step"))).alias("early"), F.max("step").alias("end"))
    ended = stop.select("run_id", F.coalesce("early", "end").alias("stop_step"), F.col("early").isNotNull().alias("stopped"))
    seen = log.join(ended, "run_id").where("step <= stop_step")
    return seen.groupBy("run_id").agg(F.first("stop_step").alias("stop_step"), F.first("stopped").alias("stopped"), F.min_by("step", F.struct("ppl", "step")).alias("best_step"), F.min("ppl").alias("best_ppl"))


def best_checkpoint(log: DataFrame, patience: int = DEFAULTS.patience) -> DataFrame:
    """The step of highest BLEU up to the stop, ties to the earliest; runs without any BLEU have none."""
    seen = log.join(stop_point(log, patience).select("run_id", "stop_step"), "run_id").where("step <= stop_step and bleu is not null")
    return seen.groupBy("run_id").agg(F.min_by("step", F.struct(-F.col("bleu"), F.col("step"))).alias("step"), F.max("bleu").alias("bleu"))
