"""Query processing over an index of count signatures."""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, functions as F

from ..functions.distance import matrix_of
from .cluster import Codebook
from .score import KEY, backfill, dominates, few, penalty_value, query_stats, rank_topk, score_sparse
from .signature import encode_lines


class Index:
    """Codebook, postings and piece statistics; the lines are kept only for refinement."""

    def __init__(self, book: Codebook, postings: DataFrame, stats: DataFrame, step: int = 1, lines: DataFrame | None = None) -> None:
        self.book, self.postings, self.stats, self.step, self.lines = book, postings, stats, step, lines
        self.most: int | None = None  # the largest count, where it is known

    def penalty(self, kind: str, qstat: DataFrame) -> int:
        """M of a penalty; the largest count of the index is looked up once, or was stored with it."""
        if kind in ("max_dim", "infinite"):
            if self.most is None:
                self.most = penalty_value(kind, self.postings, self.stats, qstat) - 1
            return self.most + 1
        return penalty_value(kind, self.postings, self.stats, qstat)


def encode_queries(queries: DataFrame, index: Index, versions: int | None = None) -> DataFrame:
    """(query_id, version, cid, q) under the index's own window, step and codebook; by default as many shifted versions as the step."""
    versions = index.step if versions is None else versions
    out = encode_lines(queries, index.book, index.step, ("query_id",), versions)
    if versions == 1:
        out = out.withColumn("version", F.lit(0))
    return out.select("query_id", "version", "cid", F.col("n").alias("q"))


def filter_search(index: Index, queries: DataFrame, eps: int = 0, max_violations: int = 0, probes: int = 1) -> DataFrame:
    """Unranked: (query_id, version, piece_id) whose counts reach the query's, up to the slack.

    probes: a query's dimension may be met in any of the clusters whose centres are the `probes` nearest to its own
    (itself first, ties by id), their counts taken together.
    """
    qpost = encode_queries(queries, index).persist()
    if probes > 1:
        qpost = qpost.join(few(near_clusters(index.book, queries.sparkSession, probes)), qpost["cid"] == F.col("of")).select(*KEY, "of", F.col("near").alias("cid"), "q").persist()
    return dominates(index.postings, qpost, query_stats(qpost), eps, max_violations)


def near_clusters(book: Codebook, spark, probes: int) -> DataFrame:
    """(of, near): each cluster with the `probes` clusters of nearest centres, itself among them; size * probes rows."""
    between = matrix_of(book.distance)(book.centres, book.centres).astype(np.float64)
    between[np.arange(book.size), np.arange(book.size)] = -1
    order = np.argsort(between, axis=1, kind="stable")[:, :probes]
    return spark.createDataFrame([(i, int(j)) for i, row in enumerate(order) for j in row], "of int, near int")


def merge_versions(scored: DataFrame, k: int, merge: str = "best") -> DataFrame:
    """'best': a piece's best version, then k; 'union': the k best of every version, distinct (up to versions * k rows)."""
    if merge == "union":
        top = rank_topk(scored, k, KEY)
        best = top.groupBy("query_id", "piece_id").agg(F.max("score").alias("score"))
        return rank_topk(best, 1 << 30)
    best = scored.groupBy("query_id", "piece_id").agg(F.max("score").alias("score"))
    return rank_topk(best, k)


def search(index: Index, queries: DataFrame, k: int = 10, penalty: str = "max_dim", mismatch: bool = True, merge: str = "best", versions: int | None = None, fill: bool = False) -> DataFrame:
    """(query_id, rank, piece_id, score). A query shorter than the window has no rows."""
    qpost = encode_queries(queries, index, versions).persist()
    qstat = query_stats(qpost)
    m = index.penalty(penalty, qstat)
    scored = score_sparse(index.postings, index.stats, qpost, penalty, mismatch, m, qstat)
    if fill and penalty != "infinite":
        scored = backfill(scored, index.stats, qstat, k, m, penalty, mismatch)
    return merge_versions(scored, k, merge).select("query_id", F.col("rank").cast("int").alias("rank"), "piece_id", F.col("score").cast("long").alias("score"))


def key_versions(queries: DataFrame, keys: tuple[int, ...] = tuple(range(-6, 6))) -> DataFrame:
    """(query_id, version, line): each query in other keys; twelve by default."""
    moved = queries.select("query_id", "line", F.posexplode(F.array(*map(F.lit, keys))).alias("version", "key"))
    return moved.select("query_id", "version", F.transform("line", lambda x: x + F.col("key")).alias("line"))


def search_keys(index: Index, queries: DataFrame, k: int = 10, penalty: str = "max_dim", mismatch: bool = True, merge: str = "best") -> DataFrame:
    """search() for queries sung in any key: a piece has the score of its best key. The shifts of a step > 1 are not combined with keys."""
    qpost = encode_lines(key_versions(queries), index.book, index.step, ("query_id", "version")).withColumnRenamed("n", "q").persist()
    qstat = query_stats(qpost)
    scored = score_sparse(index.postings, index.stats, qpost, penalty, mismatch, index.penalty(penalty, qstat), qstat)
    return merge_versions(scored, k, merge).select("query_id", F.col("rank").cast("int").alias("rank"), "piece_id", F.col("score").cast("long").alias("score"))


def search_refine(index: Index, queries: DataFrame, candidates: int = 100, k: int = 10) -> DataFrame:
    """Signature candidates, then the sub-sequence warp scan on them only."""
    from .baselines import warp_scores

    found = search(index, queries, candidates)
    lines = index.lines.join(found.select("piece_id").distinct(), "piece_id", "left_semi")
    scored = warp_scores(lines, queries).join(found.select("query_id", "piece_id"), ["query_id", "piece_id"])
    return rank_topk(scored, k, ascending=True).select("query_id", F.col("rank").cast("int").alias("rank"), "piece_id", "score")


def with_metadata(answers: DataFrame, dims: DataFrame, key: str) -> DataFrame:
    """Answers with the attributes of their pieces (left: unknown pieces stay)."""
    return answers.join(dims.withColumnRenamed(key, "piece_id"), "piece_id", "left")


def metadata_search(dims: DataFrame, key: str, columns: list[str], keyword: str) -> DataFrame:
    """Conventional alternative: ids whose descriptive columns contain the keyword."""
    cond = F.lit(False)
    for c in columns:
        cond = cond | F.lower(F.coalesce(F.col(c).cast("string"), F.lit(""))).contains(keyword.lower())
    return dims.where(cond).select(F.col(key).alias("piece_id"), *columns)
