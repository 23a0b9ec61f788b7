"""Accuracy measures over tasks and reports over a usage log."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def first_program(results: DataFrame) -> DataFrame:
    """The verdict of a task is that of its first program."""
    return results.where("l2_rank = 1")


def precision(results: DataFrame, tasks: DataFrame) -> DataFrame:
    """Solved and all tasks per system and category, with a row for all categories."""
    out = results.join(tasks, "task_id").rollup("system", "category").agg(F.count("*").alias("n_tasks"), F.count_if("solved").alias("n_solved"))
    return out.where("system is not null").select("system", F.coalesce("category", F.lit("all")).alias("category"), "n_tasks", "n_solved", F.round(F.lit(100.0) * F.col("n_solved") / F.col("n_tasks"), 1).alias("percent"))


def any_suggestion(results: DataFrame) -> DataFrame:
    """The lenient score: a task counts if any of its suggestions is right."""
    return results.groupBy("task_id").agg(F.bool_or("solved").alias("solved"))


def render_log(conversations: DataFrame) -> DataFrame:
    """A stand-in usage log: one submission per turn, with verdicts by arithmetic on its keys."""
    k = F.col("conv_id") + F.col("turn")
    log = conversations.select("conv_id", "turn", F.length("text").alias("n_chars"), (1 + F.col("turn") % 4).alias("n_examples"), (k % 11 < 8).alias("consistent"))
    log = log.withColumn("rank1_ok", F.col("consistent") & ((F.col("conv_id") * 7 + F.col("turn")) % 9 < 5))
    cause = F.when(F.col("n_examples") <= 2, "few_examples").when(F.col("n_chars") < 30, "ill_formed").when(F.col("conv_id") % 9 == 0, "missing_mapping").otherwise("missing_functionality")
    return log.withColumn("failure", F.when(~F.col("consistent"), cause))


def log_report(log: DataFrame) -> DataFrame:
    return log.agg(F.count("*").alias("n_tasks"), F.count_if("consistent").alias("n_consistent"), F.count_if("rank1_ok").alias("n_rank1"), F.count_if(~F.col("consistent") & (F.col("n_examples") <= 2)).alias("n_few_examples"))


def failure_taxonomy(log: DataFrame) -> DataFrame:
    return log.where("failure is not null").groupBy("failure").agg(F.count("*").alias("n"))


def topic_mix(examples: DataFrame) -> DataFrame:
    """Tasks of each category and their share in per cent."""
    counts = examples.select("task_id", "category").distinct().groupBy("category").agg(F.count("*").alias("n_tasks"))
    return counts.join(F.broadcast(counts.agg(F.sum("n_tasks").alias("all")))).select("category", "n_tasks", F.round(F.lit(100.0) * F.col("n_tasks") / F.col("all"), 1).alias("percent"))
