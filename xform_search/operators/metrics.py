"""Accuracy and cost measures over results, truths and candidates."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F


def recall_at(result: DataFrame, truth: DataFrame, ks: list[int]) -> DataFrame:
    """(k, recall): the share of the true best k that the result's best k holds, averaged over the truth's queries."""
    spark = truth.sparkSession
    every = spark.createDataFrame([(k,) for k in ks], "k long")
    marked = truth.select("qid", "id", F.col("rank").alias("true_rank")).join(result.select("qid", "id", F.col("rank").alias("found_rank")), ["qid", "id"], "left")
    crossed = marked.join(F.broadcast(every), F.col("true_rank") <= F.col("k"))
    per = crossed.groupBy("k", "qid").agg((F.sum(F.when(F.col("found_rank") <= F.col("k"), 1).otherwise(0)) / F.count("*")).alias("r"))
    return per.groupBy("k").agg(F.avg("r").alias("recall"))


def selectivity(candidates: DataFrame, n: int, queries: list[int]) -> DataFrame:
    """(qid, verified, selectivity): verified rows and their share of all, 0 where a query found nothing."""
    spark = candidates.sparkSession
    every = spark.createDataFrame([(q,) for q in queries], "qid long")
    counted = candidates.groupBy("qid").agg(F.countDistinct("id").alias("verified"))
    return every.join(counted, "qid", "left").select("qid", F.coalesce("verified", F.lit(0)).alias("verified"), (F.coalesce("verified", F.lit(0)) / F.lit(max(1, n))).alias("selectivity"))


def evaluate(result: DataFrame, truth: DataFrame, candidates: DataFrame, n: int, k: int) -> DataFrame:
    """(qid, recall, selectivity, ratio) of each query; a ratio of 1 is what a partial scan has."""
    qids = [r["qid"] for r in truth.select("qid").distinct().collect()]
    hit = truth.where(F.col("rank") <= k).join(result.select("qid", "id", F.lit(1).alias("hit")), ["qid", "id"], "left")
    recall = hit.groupBy("qid").agg((F.sum(F.coalesce("hit", F.lit(0))) / F.count("*")).alias("recall"))
    both = recall.join(selectivity(candidates, n, qids), "qid")
    return both.select("qid", "recall", "selectivity", F.when(F.col("recall") > 0, F.col("selectivity") / F.col("recall")).alias("ratio"))


def miss_ratio(log: DataFrame) -> DataFrame:
    """(qid, misses, ratio): rebuilds so far and their share of the queries so far; ``log``: qid, reindexed."""
    # one row for each query of the batch
    running = Window.orderBy("qid").rowsBetween(Window.unboundedPreceding, 0)
    return log.select("qid", F.sum("reindexed").over(running).cast("long").alias("misses"), (F.sum("reindexed").over(running) / F.count("*").over(running)).alias("ratio"))


def break_even(reindex_s: float, lazy_net_s: float, other_s: float) -> float:
    """The miss ratio at which lazy rebuilding costs as much as a method without rebuilds."""
    return max(0.0, (other_s - lazy_net_s) / reindex_s)


def operation_counts(n: int, d: int, r: int, rows: int, keep: int, tables: int, per_table: int, share: float) -> dict[str, float]:
    """Multiply-adds of one query: the exact scan, the sketch and its survivors, the index and its candidates."""
    wide = 1 << max(0, (d + 1).bit_length())
    log = wide.bit_length() - 1
    return {
        "exact": float(n * r * d),
        "sketch": float(rows * r * d + n * rows * d + keep * r * d),
        "index_query": float(tables * per_table * r * (3 * wide * log + 4 * wide)),
        "index_verify": float(share * n * r * d),
        "index_build": float(n * tables * per_table * (3 * wide * log + 4 * wide)),
        "index_build_naive": float(n * tables * per_table * (d + 2) ** 2),
    }


def index_days(rows: float, functions: int, microseconds: float) -> float:
    """Days to hash so many rows with so many functions."""
    return rows * functions * microseconds / 1e6 / 86400
