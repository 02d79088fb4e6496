"""Leave-one-event-out errors and the measures over them."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def constant_errors(labels: DataFrame) -> DataFrame:
    """Errors of the mean of all other events' stay ratios: the floor every method has to beat."""
    by = labels.groupBy("event_id").agg(F.sum("stay_ratio").alias("s"), F.count("stay_ratio").alias("n"))
    every = Window.partitionBy()
    rest = by.select("event_id", ((F.sum("s").over(every) - F.col("s")) / (F.sum("n").over(every) - F.col("n"))).alias("guess"))
    return labels.join(F.broadcast(rest), "event_id").select(F.lit("constant").alias("method"), "event_id", F.lit(1).alias("round"), "o", "d", F.abs(F.col("stay_ratio") - F.col("guess")).alias("ae"))


def mae_average(errors: DataFrame) -> DataFrame:
    return errors.groupBy("method").agg(F.round(F.avg("ae"), 6).alias("mae_average"))


def mae_worst(errors: DataFrame) -> DataFrame:
    return errors.groupBy("method", "event_id").agg(F.avg("ae").alias("m")).groupBy("method").agg(F.round(F.max("m"), 6).alias("mae_worst"))


def error_profile(errors: DataFrame) -> DataFrame:
    q = lambda p: F.round(F.percentile("ae", F.lit(p)), 6)
    return errors.groupBy("method", "event_id").agg(F.round(F.min("ae"), 6).alias("low"), q(0.25).alias("q1"), q(0.5).alias("median"), q(0.75).alias("q3"), F.round(F.max("ae"), 6).alias("high"), F.round(F.avg("ae"), 6).alias("mean"))


def stability_cdf(errors: DataFrame) -> DataFrame:
    """Each round's error (mean over events) less the method's mean, with its cumulative share."""
    per = errors.groupBy("method", "round", "event_id").agg(F.avg("ae").alias("m")).groupBy("method", "round").agg(F.avg("m").alias("m"))
    off = per.withColumn("offset", F.round(F.col("m") - F.avg("m").over(Window.partitionBy("method")), 6))
    return off.select("method", "round", "offset", F.round(F.cume_dist().over(Window.partitionBy("method").orderBy("offset")), 6).alias("share"))


def event_share(labels: DataFrame) -> DataFrame:
    n = labels.groupBy("event_id").agg(F.count("*").alias("pairs"))
    return n.withColumn("share", F.round(F.col("pairs") / F.sum("pairs").over(Window.partitionBy()), 6))


def stability_spread(errors: DataFrame) -> DataFrame:
    """Deviation and quartile distance of the rounds' offsets: smaller is stabler."""
    q = lambda p: F.percentile("offset", F.lit(p))
    return stability_cdf(errors).groupBy("method").agg(F.round(F.stddev_samp("offset"), 6).alias("sd"), F.round(q(0.75) - q(0.25), 6).alias("iqr"))
