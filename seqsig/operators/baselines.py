"""Baselines: warp scan, gram coverage, segment nearest neighbours, exact sub-string."""

from __future__ import annotations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F, types as T

from ..functions.distance import FAR, line_grids, matrix_of, subsequence_warp, subsequence_warps, warp_matrix, window_warp
from ..functions.pitchline import collapse
from .cluster import segs_of
from .score import few, rank_topk
from .search import key_versions
from .segment import segment_dictionary, slide_segments, spread


def _query_rows(queries: DataFrame) -> list[tuple[int, np.ndarray]]:
    """A batch of queries as arrays: the stated query set, bounded by its caller."""
    return sorted((r["query_id"], np.array(r["line"], np.int64)) for r in queries.select("query_id", "line").collect())


def _moved(query: np.ndarray, mode: str) -> list[np.ndarray]:
    if mode == "first":
        return [query - query[0]] if len(query) else [query]
    if mode == "median":
        return [query - int(np.sort(query)[(len(query) - 1) // 2])] if len(query) else [query]
    if mode == "keys":
        return [query + k for k in range(-6, 6)]
    return [query]


def warp_scores(lines: DataFrame, queries: DataFrame, mode: str = "subsequence", transpose: str = "none", top: int | None = None, band: int | None = None, prune: bool = False) -> DataFrame:
    """(query_id, piece_id, score): least warping distance of each query to any part of each piece.

    mode 'windows' measures whole windows of the query's own length instead. transpose: 'none'; 'first' and 'median'
    normalise both sides; 'keys' takes the best of 12 keys. top: keep the best of each query within a batch (the rest
    cannot be among the best overall); windows that cannot be nearer than the task's top-th best are not measured.
    Lines are dealt to as many tasks as there are cores, once; queries are broadcast.
    prune (with top): pieces are measured in the order of their range bound, and not at all once the bound exceeds the
    top-th best distance that the task has seen for the query.
    """
    rows = _query_rows(queries)
    shipped = lines.sparkSession.sparkContext.broadcast(rows)

    def windows(query: np.ndarray, own: list[np.ndarray], grids, limit: np.ndarray | None) -> np.ndarray:
        best = np.full(len(own), int(FAR), np.int64)
        for q in _moved(query, transpose):
            if band is None:
                window_warp(q, grids, best, limit)
                continue
            for i, x in enumerate(own):
                if len(q) and len(x) >= len(q):
                    best[i] = min(best[i], int(warp_matrix(np.lib.stride_tricks.sliding_window_view(x, len(q)).astype(np.int32), q[None, :].astype(np.int32), band).min()))
        if limit is not None:
            limit[:] = np.sort(np.r_[limit, best])[: len(limit)]
            best[best > limit[-1]] = FAR
        return best

    def parts(own: list[np.ndarray], grids):
        """(query_id, distances) of all queries, those of one length together."""
        lengths: dict[int, list] = {}
        for qid, query in shipped.value:
            lengths.setdefault(len(query), []).append((qid, _moved(query, transpose)))
        for m, some in lengths.items():
            for at in range(0, len(some), 16):
                asked = some[at : at + 16]
                d = subsequence_warps(np.concatenate([q for _, q in asked]), grids, len(own)) if m else np.zeros((sum(len(q) for _, q in asked), len(own)), np.int64)
                yield from zip((qid for qid, _ in asked), d.reshape(len(asked), -1, len(own)).min(1))

    def within(query: np.ndarray, own: list[np.ndarray], limit: np.ndarray) -> np.ndarray:
        """Distances, FAR where the bound alone exceeds the limit; `limit` holds the best so far and is updated."""
        out = np.full(len(own), int(FAR), np.int64)
        bound = np.array([range_bound(query, x) for x in own], np.int64)
        order = np.argsort(bound, kind="stable")
        for i in range(0, len(order), 128):
            pick = order[i : i + 128]
            pick = pick[bound[pick] <= limit[-1]]
            if not len(pick):
                break
            some = [own[j] for j in pick]
            out[pick] = subsequence_warp(query, some)
            limit[:] = np.sort(np.r_[limit, out[pick]])[: len(limit)]
        return out

    def run(batches):
        limits = {qid: np.full(top or 1, int(FAR), np.int64) for qid, _ in shipped.value}
        for batch in batches:
            for at in range(0, batch.num_rows, 1024):
                part = batch.slice(at, 1024)
                ids = part.column("piece_id").to_numpy(zero_copy_only=False)
                own = [np.array(x if x is not None else [], np.int64) for x in part.column("line").to_pylist()]
                if transpose in ("first", "median"):
                    own = [_moved(x, transpose)[0] for x in own]
                grids = line_grids(own)
                q_out, p_out, s_out = [], [], []
                if mode == "windows":
                    found = ((qid, windows(query, own, grids, limits[qid] if top else None)) for qid, query in shipped.value)
                elif prune and top:
                    found = ((qid, within(query, own, limits[qid])) for qid, query in shipped.value)
                else:
                    found = parts(own, grids)
                for qid, d in found:
                    pick = np.flatnonzero(d < FAR)
                    if top is not None and len(pick) > top:
                        pick = pick[np.lexsort((ids[pick], d[pick]))[:top]]
                    q_out.append(np.full(len(pick), qid))
                    p_out.append(ids[pick])
                    s_out.append(d[pick])
                cols = [np.concatenate(x) if x else np.zeros(0, np.int64) for x in (q_out, p_out, s_out)]
                yield pa.RecordBatch.from_arrays([pa.array(c, pa.int64()) for c in cols], names=["query_id", "piece_id", "score"])

    return spread(lines.select("piece_id", "line"), "piece_id").mapInArrow(run, "query_id long, piece_id long, score long")


def warp_scan(lines: DataFrame, queries: DataFrame, k: int = 10, mode: str = "subsequence", transpose: str = "none", prefilter: bool = False) -> DataFrame:
    """The k pieces of least distance: (query_id, rank, piece_id, score)."""
    if prefilter and (mode, transpose) != ("subsequence", "none"):
        raise ValueError("the range bound holds for plain sub-sequence distances only")
    scored = warp_scores(lines, queries, mode, transpose, k, prune=prefilter)
    return rank_topk(scored, k, ascending=True).select("query_id", F.col("rank").cast("int").alias("rank"), "piece_id", "score")


def range_bound(query: np.ndarray, line: np.ndarray) -> int:
    """Each query beat aligns with some pitch of the line, so its distance to the line's range is due."""
    if not len(line):
        return int(FAR)
    return int((np.maximum(0, query - line.max()) + np.maximum(0, line.min() - query)).sum())


def range_bounds(lines: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, piece_id, bound): every query beat aligns with a pitch within the piece's range, so its distance to the range is due."""
    ranges = lines.where(F.size("line") > 0).select("piece_id", F.array_min("line").alias("lo"), F.array_max("line").alias("hi"))
    q = few(queries.select("query_id", F.col("line").alias("q")))
    over = F.transform("q", lambda x: F.greatest(F.lit(0), x - F.col("hi")) + F.greatest(F.lit(0), F.col("lo") - x))
    return ranges.crossJoin(q).select("query_id", "piece_id", F.aggregate(over, F.lit(0).cast("long"), lambda a, x: a + x).alias("bound"))


def grams(lines: DataFrame, q: int = 3, key: str = "piece_id", on: str = "beats") -> DataFrame:
    """(key, gram, n): distinct q-grams with their counts, over beats or over notes (runs collapsed)."""
    src = lines.withColumn("line", collapse(F.col("line"))) if on == "runs" else lines
    return slide_segments(src, q, 1, (key,)).groupBy(key, F.col("seg").alias("gram")).agg(F.count(F.lit(1)).cast("int").alias("n"))


def gram_scores(lines: DataFrame, queries: DataFrame, q: int = 3, mode: str = "set", on: str = "beats") -> DataFrame:
    """(query_id, piece_id, score): query grams present; 'bag' counts them; 'all' keeps pieces that hold every gram."""
    asked = grams(queries, q, "query_id", on).withColumnRenamed("n", "m")
    asked = few(asked.persist())
    hit = grams(lines, q, "piece_id", on).join(asked, "gram")
    score = F.sum(F.least("n", "m")) if mode == "bag" else F.count(F.lit(1))
    out = hit.groupBy("query_id", "piece_id").agg(score.cast("long").alias("score"))
    if mode == "all":
        out = out.join(few(asked.groupBy("query_id").agg(F.count(F.lit(1)).alias("size"))), "query_id").where("score = size").drop("size")
    return out


def gram_search(lines: DataFrame, queries: DataFrame, q: int = 3, k: int = 10, mode: str = "set", on: str = "beats", transpose: str = "none") -> DataFrame:
    """The k pieces of most query grams: (query_id, rank, piece_id, score). transpose 'keys': a piece has the score of its best of 12 keys."""
    if transpose == "keys":
        moved = key_versions(queries).select((F.col("query_id") * 16 + F.col("version")).alias("query_id"), "line")
        scored = gram_scores(lines, moved, q, mode, on).groupBy(F.shiftright("query_id", 4).alias("query_id"), "piece_id").agg(F.max("score").alias("score"))
    else:
        scored = gram_scores(lines, queries, q, mode, on)
    return rank_topk(scored, k).select("query_id", F.col("rank").cast("int").alias("rank"), "piece_id", "score")


def gram_vocabulary(lines: DataFrame, qs: tuple[int, ...] = (2, 3, 4, 5)) -> DataFrame:
    """(q, total, distinct_grams) for a sweep of q."""
    out = None
    for q in qs:
        part = slide_segments(lines, q).groupBy("seg").agg(F.count(F.lit(1)).alias("c")).agg(F.coalesce(F.sum("c"), F.lit(0)).alias("total"), F.count(F.lit(1)).alias("distinct_grams")).select(F.lit(q).alias("q"), "total", "distinct_grams")
        out = part if out is None else out.union(part)
    return out


def segment_knn_search(lines: DataFrame, queries: DataFrame, width: int = 8, k_segments: int = 10, k: int = 10, merge: str = "votes", distance: str = "warp") -> DataFrame:
    """One sub-query a query segment: its k nearest distinct data segments; pieces that hold them gain a vote, or lose the distance.

    Ties in distance by segment. merge 'votes': score = number of query segments with a hit; 'distance': minus the sum of
    each hit's least distance, a query segment without a hit in the piece costing that sub-query's largest distance.
    """
    parts = slide_segments(queries, width, 1, ("query_id",)).persist()
    shipped = lines.sparkSession.sparkContext.broadcast([(r["query_id"], r["off"], r["seg"]) for r in parts.select("query_id", "off", "seg").collect()])
    segments = slide_segments(lines, width)
    dictionary = segment_dictionary(segments)

    def run(batches):
        asked = shipped.value
        for batch in batches:
            if not batch.num_rows or not asked:
                continue
            segs = segs_of(batch.column("seg"), width)
            m = matrix_of(distance)(segs, np.array([x[2] for x in asked], np.int32))
            rank = np.lexsort(tuple(segs[:, i] for i in range(width - 1, -1, -1)))  # segment order for ties
            m = m[rank]
            best = np.argsort(m, axis=0, kind="stable")[:k_segments]
            cols = np.arange(len(asked))
            at = rank[best].ravel()
            yield pa.RecordBatch.from_arrays(
                [pa.array(np.tile([x[0] for x in asked], len(best)), pa.int64()), pa.array(np.tile([x[1] for x in asked], len(best)), pa.int32()), batch.column("seg").take(pa.array(at)), pa.array(m[best, cols].ravel().astype(np.int64))],
                names=["query_id", "off", "seg", "d"],
            )

    near = dictionary.mapInArrow(run, "query_id long, off int, seg array<int>, d long")
    from pyspark.sql import Window

    w = Window.partitionBy("query_id", "off").orderBy("d", "seg")
    near = near.withColumn("r", F.row_number().over(w)).where(F.col("r") <= k_segments).drop("r")
    where = segments.join(few(near.select("seg").distinct()), "seg").select("piece_id", "seg").distinct()
    hits = where.join(near, "seg").groupBy("query_id", "off", "piece_id").agg(F.min("d").alias("d"))
    if merge == "votes":
        scored = hits.groupBy("query_id", "piece_id").agg(F.count(F.lit(1)).cast("long").alias("score"))
    else:
        worst = near.groupBy("query_id", "off").agg(F.max("d").alias("w"))
        total = worst.groupBy("query_id").agg(F.sum("w").alias("w_all"))
        scored = hits.join(worst, ["query_id", "off"]).groupBy("query_id", "piece_id").agg(F.sum(F.col("w") - F.col("d")).alias("gain")).join(total, "query_id").select("query_id", "piece_id", (F.col("gain") - F.col("w_all")).cast("long").alias("score"))
    return rank_topk(scored, k).select("query_id", F.col("rank").cast("int").alias("rank"), "piece_id", "score")


def exact_substring(lines: DataFrame, queries: DataFrame) -> DataFrame:
    """(query_id, piece_id) where the query's line occurs verbatim: ground truth."""
    key = lambda c: F.concat(F.lit(","), F.array_join(F.transform(c, lambda x: x.cast("string")), ","), F.lit(","))
    text = lines.select("piece_id", key("line").alias("t"))
    asked = few(queries.where(F.size("line") > 0).select("query_id", key("line").alias("q")))
    return text.join(asked, F.col("t").contains(F.col("q"))).select("query_id", "piece_id")


@F.pandas_udf(T.LongType())
def sub_warp(query: pd.Series, line: pd.Series) -> pd.Series:
    """SQL function: least warping distance of a query to any part of a line; null if either is empty."""
    return pd.Series([None if q is None or x is None or not len(q) or not len(x) else int(subsequence_warp(np.asarray(q), [np.asarray(x)])[0]) for q, x in zip(query, line)], dtype="Int64")
