"""Accuracy, ranks, work and time."""

from __future__ import annotations

import time

from pyspark.sql import DataFrame, functions as F

from ..operators.score import few
from ..operators.segment import segment_count


def accuracy_at(answers: DataFrame, queries: DataFrame, ks: tuple[int, ...] = (1, 5, 10, 20)) -> DataFrame:
    """(k, n_queries, hits): queries whose true piece is among the first k answers."""
    truth = few(queries.where(F.col("truth_id").isNotNull()).groupBy("query_id").agg(F.first("truth_id").alias("truth_id")))
    n = truth.agg(F.count(F.lit(1)).alias("n_queries"))
    found = answers.join(truth, "query_id").where("piece_id = truth_id").groupBy("query_id").agg(F.min("rank").alias("rank"))
    cells = [F.sum((F.col("rank") <= k).cast("long")).alias(f"k{k}") for k in ks]
    wide = found.agg(*cells).crossJoin(n)
    stack = ", ".join(f"{k}, coalesce(k{k}, 0L)" for k in ks)
    return wide.selectExpr("n_queries", f"stack({len(ks)}, {stack}) AS (k, hits)").select("k", "n_queries", "hits")


def accuracy_rows(answers: DataFrame, queries: DataFrame, method: str, param: str, ks=(1, 5, 10, 20)) -> DataFrame:
    return accuracy_at(answers, queries, ks).select(F.lit(method).alias("method"), F.lit(param).alias("param"), "k", "n_queries", "hits")


def rank_stats(scored: DataFrame, queries: DataFrame, ascending: bool = False) -> DataFrame:
    """(query_id, best_rank, worst_rank): the true piece's rank if ties fall its way, and if not."""
    truth = few(queries.select("query_id", "truth_id"))
    own = scored.join(truth, "query_id").where("piece_id = truth_id").select("query_id", F.col("score").alias("own"))
    better = F.col("score") < F.col("own") if ascending else F.col("score") > F.col("own")
    return scored.join(few(own), "query_id").groupBy("query_id").agg((F.sum(better.cast("long")) + 1).alias("best_rank"), F.sum((better | (F.col("score") == F.col("own"))).cast("long")).alias("worst_rank"))


def mean_reciprocal_rank(answers: DataFrame, queries: DataFrame) -> DataFrame:
    n = queries.select("query_id").distinct().agg(F.count(F.lit(1)).alias("n"))
    hit = answers.join(few(queries.select("query_id", "truth_id")), "query_id").where("piece_id = truth_id").groupBy("query_id").agg(F.min("rank").alias("r")).agg(F.coalesce(F.sum(1 / F.col("r")), F.lit(0.0)).alias("s"))
    return hit.crossJoin(n).select((F.col("s") / F.col("n")).alias("mrr"))


def selectivity(kept: DataFrame, stats: DataFrame) -> DataFrame:
    """(query_id, kept, pieces): pieces that pass the filter."""
    n = stats.agg(F.count(F.lit(1)).alias("pieces"))
    return kept.select("query_id", "piece_id").distinct().groupBy("query_id").agg(F.count(F.lit(1)).alias("kept")).crossJoin(n)


def work_counters(lines: DataFrame, queries: DataFrame, width: int, step: int, d: int) -> DataFrame:
    """Hardware-free work: segments, assignment distance evaluations and cells, and the warp scan's cells for the same queries."""
    s = lines.agg(F.sum(segment_count(F.size("line"), width, step)).cast("long").alias("segments"), F.sum(F.size("line")).cast("long").alias("beats"))
    q = queries.agg(F.sum(segment_count(F.size("line"), width, step)).cast("long").alias("query_segments"), F.sum(F.size("line")).cast("long").alias("query_beats"))
    return s.crossJoin(q).select("segments", "query_segments", (F.col("segments") * d).alias("build_distances"), (F.col("query_segments") * d).alias("query_distances"), (F.col("query_segments") * d * width * width).alias("query_cells"), (F.col("beats") * F.col("query_beats")).alias("scan_cells"))


def timed(make) -> tuple[DataFrame, float]:
    """Run a DataFrame to the end (rows kept in memory) and its seconds."""
    began = time.perf_counter()
    df = make().persist()
    df.count()
    return df, time.perf_counter() - began


def measured(make, queries: DataFrame, method: str, param: str, ks=(1, 5, 10, 20)) -> DataFrame:
    """accuracy_rows of the answers that make() returns, with the seconds that they took, as rows: a sweep of many then has no joins of each in its plan.

    Read are the first answers of a stated set of queries, max(ks) a query.
    """
    answers, seconds = timed(make)
    truth = {r["query_id"]: r["truth_id"] for r in queries.where(F.col("truth_id").isNotNull()).select("query_id", "truth_id").collect()}
    best: dict[int, int] = {}
    for r in answers.where(F.col("rank") <= max(ks)).select("query_id", "piece_id", "rank").collect():
        if r["query_id"] in truth and r["piece_id"] == truth[r["query_id"]]:
            best[r["query_id"]] = min(r["rank"], best.get(r["query_id"], r["rank"]))
    answers.unpersist()
    rows = [(method, param, k, len(truth), sum(rank <= k for rank in best.values()), seconds) for k in ks]
    return queries.sparkSession.createDataFrame(rows, "method string, param string, k int, n_queries long, hits long, seconds double")


def compare_methods(rows: DataFrame, reference: str = "warp") -> DataFrame:
    """(method, param, k, accuracy, relative_accuracy, speed_up) of measured rows against the reference's at the same param and k."""
    base = rows.where(F.col("method") == reference).select("param", "k", F.col("hits").alias("base_hits"), F.col("seconds").alias("base_seconds"))
    both = rows.join(F.broadcast(base), ["param", "k"])
    return both.select("method", "param", "k", (F.col("hits") / F.col("n_queries")).alias("accuracy"), F.try_divide("hits", "base_hits").alias("relative_accuracy"), F.try_divide("base_seconds", "seconds").alias("speed_up"))
