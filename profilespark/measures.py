"""Accuracy and cost measures."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from profilespark.operators.tiles import haloed


def correlation_to_oracle(pred: DataFrame, oracle: DataFrame) -> DataFrame:
    """Pearson correlation, MSE and MAE of predicted against oracle values over the windows that both have."""
    both = pred.select("series_id", "start", F.col("corr").alias("p")).join(oracle.select("series_id", "start", F.col("corr").alias("o")), ["series_id", "start"])
    return both.agg(F.corr("p", "o").alias("pearson"), F.avg((F.col("p") - F.col("o")) ** 2).alias("mse"), F.avg(F.abs(F.col("p") - F.col("o"))).alias("mae"), F.count("*").alias("n"))


def detection_rates(events: DataFrame) -> DataFrame:
    """Found share by weight and in total (weight null) of ``events(weight, found)``."""
    return events.rollup("weight").agg(F.count("*").alias("events"), F.sum("found").alias("found"), F.round(F.sum("found") / F.count("*"), 6).alias("rate"))


def false_share(profile: DataFrame, catalogue: DataFrame, threshold: float, slot: int) -> DataFrame:
    """Firing slots without an event over all slots without an event."""
    slots = profile.groupBy("series_id", F.floor(F.col("start") / slot).alias("slot")).agg(F.max((F.col("corr") >= threshold).cast("int")).alias("fired"))
    busy = catalogue.select("series_id", F.explode(F.sequence(F.floor(F.col("first") / slot), F.floor(F.col("last") / slot))).alias("slot")).distinct()
    free = slots.join(busy, ["series_id", "slot"], "left_anti")
    return free.agg(F.sum("fired").alias("fired"), F.count("*").alias("slots"), F.round(F.sum("fired") / F.count("*"), 6).alias("share"))


def confusion(rows: DataFrame, truth: str = "truth", label: str = "label") -> DataFrame:
    return rows.groupBy(truth).pivot(label).count().na.fill(0)


def accuracy(rows: DataFrame, truth: str = "truth", label: str = "label") -> DataFrame:
    """Accuracy, and the mean of the classes' accuracies, of labelled rows."""
    per = rows.groupBy(truth).agg(F.count("*").alias("n"), F.sum((F.col(truth) == F.col(label)).cast("int")).alias("ok"))
    return per.agg(F.round(F.sum("ok") / F.sum("n"), 6).alias("accuracy"), F.round(F.avg(F.col("ok") / F.col("n")), 6).alias("balanced"), F.sum("n").alias("n"))


def mcnemar(rows: DataFrame, truth: str, a: str, b: str) -> DataFrame:
    """Windows that only model a, or only model b, labels rightly, and the statistic with continuity correction."""
    only = rows.agg(
        F.sum(((F.col(a) == F.col(truth)) & (F.col(b) != F.col(truth))).cast("int")).alias("only_a"), F.sum(((F.col(a) != F.col(truth)) & (F.col(b) == F.col(truth))).cast("int")).alias("only_b")
    )
    n = F.col("only_a") + F.col("only_b")
    return only.withColumn("chi2", F.when(n > 0, F.round((F.abs(F.col("only_a") - F.col("only_b")) - 1) * (F.abs(F.col("only_a") - F.col("only_b")) - 1) / n, 6)))


def smoothness(profile: DataFrame) -> DataFrame:
    """Mean absolute first difference of each series."""
    w = Window.partitionBy("series_id", "chunk").orderBy("start")
    rows = haloed(profile.select("series_id", "start", "corr"), 1, 0, "start")
    return rows.withColumn("d", F.abs(F.col("corr") - F.lag("corr").over(w))).filter("own").groupBy("series_id").agg(F.round(F.avg("d"), 6).alias("roughness"), F.count("d").alias("n"))


def anomaly_hit(lowest: DataFrame, first: int, last: int, m: int) -> DataFrame:
    """Whether the reported windows overlap the altered stretch."""
    return lowest.withColumn("hit", ((F.col("start") + m - 1 >= first) & (F.col("start") <= last)).cast("int"))


def error_by_offset(pred: DataFrame, oracle: DataFrame, n_out: int) -> DataFrame:
    """Mean absolute error at each place of the network's output."""
    both = pred.select("series_id", "start", F.col("corr").alias("p")).join(oracle.select("series_id", "start", F.col("corr").alias("o")), ["series_id", "start"])
    return both.groupBy((F.col("start") % n_out).alias("offset")).agg(F.round(F.avg(F.abs(F.col("p") - F.col("o"))), 6).alias("mae"), F.count("*").alias("n"))


def histogram(profile: DataFrame, low: float = 0.5, high: float = 1.0, bins: int = 10) -> DataFrame:
    """Windows by graded value; bin 0 is below ``low``, bins + 1 is ``high`` and above."""
    return profile.groupBy(F.width_bucket("corr", F.lit(low), F.lit(high), F.lit(bins)).alias("bin")).agg(F.count("*").alias("n"))


def drift_score(profile: DataFrame, threshold: float, slot: int) -> DataFrame:
    """Share of windows below the threshold, and mean value, per slot: a rising share tells that the archive no longer fits."""
    return profile.groupBy("series_id", F.floor(F.col("start") / slot).alias("slot")).agg(
        F.round(F.avg((F.col("corr") < threshold).cast("double")), 6).alias("low_share"), F.round(F.avg("corr"), 6).alias("mean_corr"), F.count("*").alias("n")
    )
