"""Measures per group over scored rows (group_id, p: probability, y: 0 or 1)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def val_accuracy(scored: DataFrame) -> DataFrame:
    return scored.groupBy("group_id").agg(F.avg(((F.col("p") > 0.5).cast("int") == F.col("y")).cast("double")).alias("accuracy"))


def logloss(scored: DataFrame) -> DataFrame:
    p = F.least(F.greatest("p", F.lit(1e-12)), F.lit(1 - 1e-12))
    return scored.groupBy("group_id").agg(F.round(F.avg(-F.when(F.col("y") == 1, F.log(p)).otherwise(F.log(1 - p))), 6).alias("logloss"))


def confusion(scored: DataFrame) -> DataFrame:
    hit = lambda a, b: F.count_if(((F.col("p") > 0.5) == F.lit(bool(a))) & (F.col("y") == b))
    return scored.groupBy("group_id").agg(hit(1, 1).alias("tp"), hit(1, 0).alias("fp"), hit(0, 1).alias("fn"), hit(0, 0).alias("tn"))


def prf1(scored: DataFrame) -> DataFrame:
    """Precision, recall and F1; null where a denominator is zero."""
    c = confusion(scored)
    ratio = lambda a, b: F.when(b > 0, F.round(a / b, 6))
    tp, fp, fn = F.col("tp"), F.col("fp"), F.col("fn")
    return c.select("group_id", ratio(tp, tp + fp).alias("precision"), ratio(tp, tp + fn).alias("recall"), ratio(2 * tp, 2 * tp + fp + fn).alias("f1"))


def rmse(scored: DataFrame) -> DataFrame:
    return scored.groupBy("group_id").agg(F.round(F.sqrt(F.avg((F.col("p") - F.col("y")) ** 2)), 6).alias("rmse"))


def auc(scored: DataFrame) -> DataFrame:
    """Area under the curve by rank sums over distinct scores, ties counted half; null for groups of one class.

    Rows are counted per score first, so the window sees a row per distinct score only.
    """
    each = scored.groupBy("group_id", "p").agg(F.sum("y").alias("pos"), F.sum(1 - F.col("y")).alias("neg"))
    below = F.coalesce(F.sum("neg").over(Window.partitionBy("group_id").orderBy("p").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    x = each.withColumn("won", F.col("pos") * (below + F.col("neg") / 2)).groupBy("group_id").agg(F.sum("won").alias("won"), F.sum("pos").alias("a"), F.sum("neg").alias("b"))
    return x.select("group_id", F.when((F.col("a") > 0) & (F.col("b") > 0), F.round(F.col("won") / (F.col("a") * F.col("b")), 6)).alias("auc"))


def fairness_gap(scored: DataFrame) -> DataFrame:
    """Between the groups with most and least accuracy."""
    return val_accuracy(scored).agg((F.max("accuracy") - F.min("accuracy")).alias("gap"))


def mask_measures(masks: DataFrame) -> DataFrame:
    """Of masks (pred, mask: arrays of 0 and 1): position accuracy and intersection over union, per group."""
    agree = F.aggregate(F.zip_with("pred", "mask", lambda a, b: (a == b).cast("long")), F.lit(0).cast("long"), lambda s, x: s + x)
    both = F.aggregate(F.zip_with("pred", "mask", lambda a, b: (a * b).cast("long")), F.lit(0).cast("long"), lambda s, x: s + x)
    some = F.aggregate(F.zip_with("pred", "mask", lambda a, b: F.greatest(a, b).cast("long")), F.lit(0).cast("long"), lambda s, x: s + x)
    sums = masks.groupBy("group_id").agg(F.sum(agree).alias("agree"), F.sum(F.size("mask")).alias("n"), F.sum(both).alias("both"), F.sum(some).alias("some"))
    return sums.select("group_id", F.round(F.col("agree") / F.col("n"), 6).alias("accuracy"), F.when(F.col("some") > 0, F.round(F.col("both") / F.col("some"), 6)).alias("iou"))
