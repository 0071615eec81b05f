"""Accuracy of predictions and of recommended lists, and measures of a run from its trace."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F


def errors_by(residual: DataFrame, groups: list[Column]) -> DataFrame:
    """(groups, cells, mae, rmse) for each combination of the groups, their prefixes and all cells; ``residual`` has e."""
    rolled = residual.rollup(*groups) if groups else residual.groupBy()
    return rolled.agg(F.count(F.lit(1)).alias("cells"), F.avg(F.abs("e")).alias("mae"), F.sqrt(F.avg(F.col("e") * F.col("e"))).alias("rmse"))


def ranking(found: DataFrame, relevant: DataFrame, k: int) -> DataFrame:
    """(pattern, hits, precision, recall, ndcg) of the first k of each list.

    ``found`` is (pattern, idx, rank), ``relevant`` (pattern, idx) without repetitions; patterns without relevant rows are left out.
    """
    top = found.filter(F.col("rank") <= k)
    wanted = relevant.groupBy("pattern").agg(F.count(F.lit(1)).alias("wanted"))
    gain = F.lit(1.0) / F.log2(F.col("rank") + 1)
    hits = top.join(relevant, ["pattern", "idx"], "left_semi").groupBy("pattern").agg(F.count(F.lit(1)).alias("hits"), F.sum(gain).alias("gain"))
    places = F.sequence(F.lit(1), F.least("wanted", F.lit(k)).cast("int"))
    ideal = F.aggregate(places, F.lit(0.0), lambda s, p: s + F.lit(1.0) / F.log2(p + 1))
    joined = wanted.join(hits, "pattern", "left").withColumn("hits", F.coalesce("hits", F.lit(0)))
    return joined.select("pattern", "hits", (F.col("hits") / F.lit(k)).alias("precision"), (F.col("hits") / F.col("wanted")).alias("recall"), (F.coalesce("gain", F.lit(0.0)) / ideal).alias("ndcg"))


def network_trace(trace: pd.DataFrame) -> pd.DataFrame:
    """Bytes of each stage and of the switch after it, in the order of time: what travels in a stage, and the anchor that is published."""
    ends = trace["seconds"].cumsum()
    return pd.DataFrame({"stage": range(len(trace)), "ends": ends, "in_stage": trace["sent_bytes"], "at_switch": trace["published_bytes"], "in_stage_per_second": trace["sent_bytes"] / trace["seconds"]})


def busy_share(trace: pd.DataFrame) -> pd.DataFrame:
    """The part of the slots' time that goes into updates."""
    return pd.DataFrame({"stage": range(len(trace)), "busy": trace["busy_seconds"] / (trace["slots"] * trace["seconds"])})


def decrease(trace: DataFrame) -> DataFrame:
    """(at, decrease) of the error from stage to stage; a trace has a row for each stage."""
    return trace.select("at", (F.lag("rmse").over(Window.orderBy("at")) - F.col("rmse")).alias("decrease"))


def updates_matrix(trace: DataFrame, stages: int) -> DataFrame:
    """(cycle, s0, s1, ...): updates by cycle and stage."""
    return trace.withColumn("cycle", F.col("cycle").cast("int")).groupBy("cycle").pivot("stage", list(range(stages))).agg(F.sum("updates")).select("cycle", *(F.col(str(s)).alias(f"s{s}") for s in range(stages)))


def confusion(found: DataFrame) -> DataFrame:
    """(label, predicted, n)"""
    return found.groupBy("label", "predicted").agg(F.count(F.lit(1)).alias("n"))


def by_centroid(rows: DataFrame, size: int, classes: int = 4096) -> DataFrame:
    """(label, predicted): each row goes to the label whose mean vector has the largest cosine; ties go to the smaller label.

    ``rows`` has label and vec; there is one mean a label, at most ``classes`` are allowed.
    """
    mean = rows.groupBy("label").agg(F.array(*(F.avg(F.get("vec", F.lit(r))) for r in range(size))).alias("mean"))
    if mean.limit(classes + 1).count() > classes:
        raise ValueError("too many labels for centroids")
    from tensormill.functions.vec import cosine

    means = mean.select(F.col("label").alias("predicted"), "mean")
    listed = means.agg(F.collect_list(F.struct("predicted", "mean")).alias("means"))
    best = lambda v: F.aggregate("means", F.lit(None).cast(f"struct<score:double,predicted:{dict(rows.dtypes)['label']}>"), lambda a, m: F.when(a.isNull() | (F.round(cosine(v, m["mean"]), 9) > a["score"]) | ((F.round(cosine(v, m["mean"]), 9) == a["score"]) & (m["predicted"] < a["predicted"])), F.struct(F.round(cosine(v, m["mean"]), 9).alias("score"), m["predicted"].alias("predicted"))).otherwise(a))
    return rows.join(F.broadcast(listed)).select("label", best(F.col("vec"))["predicted"].alias("predicted"))


def clusters(spark: SparkSession, factor: DataFrame, k: int, seed: int = 1) -> DataFrame:
    """(idx, cluster) of the rows of a factor by k-means."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.functions import array_to_vector

    rows = factor.select("idx", array_to_vector("vec").alias("features"))
    return KMeans(k=k, seed=seed).fit(rows).transform(rows).select("idx", F.col("prediction").alias("cluster"))
