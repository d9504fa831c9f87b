"""Cost and accuracy measures: times by stage, distributions, speed-ups, churn shares, operation counts, agreement."""

from __future__ import annotations

import time
from contextlib import contextmanager

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


class Timer:
    """Seconds by label of materialising actions."""

    def __init__(self):
        self.seconds: list[tuple[str, float]] = []

    @contextmanager
    def __call__(self, label: str):
        t = time.time()
        yield
        self.seconds.append((label, time.time() - t))

    def frame(self, spark: SparkSession) -> DataFrame:
        return spark.createDataFrame(self.seconds, "label string, seconds double")


def distribution(times: DataFrame, value: str = "seconds") -> DataFrame:
    """Share of updates under 1 s and under 10 ms, median and 90th percentile."""
    under = lambda x: F.avg((F.col(value) < x).cast("int"))
    return times.agg(F.count("*").alias("updates"), under(1.0).alias("under_1s"), under(0.01).alias("under_10ms"), F.percentile(value, F.lit(0.5)).alias("median"), F.percentile(value, F.lit(0.9)).alias("p90"))


def speedup(ours: DataFrame, theirs: DataFrame, on: str = "update") -> DataFrame:
    """Ratio of the times of each update."""
    return ours.withColumnRenamed("seconds", "ours").join(theirs.withColumnRenamed("seconds", "theirs"), on).withColumn("factor", F.col("theirs") / F.col("ours"))


def change_sizes(delta: DataFrame, total: DataFrame) -> DataFrame:
    """Changed rows and their share of the whole table."""
    n = delta.agg(F.count("*").alias("changed"))
    return n.crossJoin(total.agg(F.count("*").alias("total"))).withColumn("share", F.col("changed") / F.col("total"))


def churn_shares(hourly: DataFrame, edits: str = "edits", n: str = "n") -> DataFrame:
    """Of the hours without a configuration edit: shares with at least one and with more than ten changes."""
    kept = hourly.where(F.col(edits) == 0)
    return kept.agg(F.count("*").alias("hours"), F.avg((F.col(n) >= 1).cast("int")).alias("share_ge1"), F.avg((F.col(n) > 10).cast("int")).alias("share_gt10"))


def model_counts(classes: DataFrame, fib_delta: DataFrame, edge_delta: DataFrame) -> DataFrame:
    """Atoms, classes, rule updates, affected classes and change points (tails of changed edges)."""
    a = classes.agg(F.count("*").alias("atoms"), F.count_distinct("ec").alias("classes"))
    b = fib_delta.agg(F.count("*").alias("rule_updates"))
    c = edge_delta.agg(F.count_distinct("ec").alias("affected_classes"), F.count_distinct("u").alias("change_points"))
    return a.crossJoin(b).crossJoin(c)


def batching_counts(delta: DataFrame) -> DataFrame:
    """Steps of a batched update by node: one first step for each pair or single rule, one second step for each (node, old, new)."""
    from .plans import model

    pairs, rest = model.pair_updates(delta)
    one = pairs.select("node", F.lit(1).alias("step1"), F.struct("old_port", "new_port").alias("t"))
    two = rest.select("node", F.lit(1).alias("step1"), F.struct(F.when(F.col("diff") < 0, F.col("port")).otherwise(0).alias("old_port"), F.when(F.col("diff") > 0, F.col("port")).otherwise(0).alias("new_port")).alias("t"))
    both = one.select("node", "step1", F.to_json("t").alias("t")).unionByName(two.select("node", "step1", F.to_json("t").alias("t")))
    return both.groupBy("node").agg(F.sum("step1").alias("step1"), F.count_distinct("t").alias("step2"))


def disagreement(a: DataFrame, b: DataFrame) -> DataFrame:
    """Rows in one but not in the other: none if both methods agree."""
    return a.exceptAll(b).unionByName(b.exceptAll(a))
