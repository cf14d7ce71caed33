"""Coverage scores of count signatures, dense and over postings.

For a query q and a piece n: a used dimension that is covered (n_i >= q_i) adds
q_i; an unused one subtracts n_i; an uncovered one costs a constant M. With T the
piece's segment total and the query's used dimensions U, the same value is

    -T - M |U| + sum over i in U with n_i > 0 of  n_i + [n_i >= q_i] (q_i + M)

so only postings of used dimensions are read, and a piece without any scores
-T - M |U|.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

KEY = ("query_id", "version")
FEW_BYTES = 64 << 20
BUCKETS = 64


def bucket_of(cid) -> Column:
    """Stored postings are partitioned by this."""
    return F.pmod(F.col(cid), F.lit(BUCKETS)).cast("int")


def own_buckets(postings: DataFrame, qpost: DataFrame) -> DataFrame:
    """Stored postings: only the buckets of the queries' dimensions, as a filter on partitions; others as they are."""
    if "bucket" not in postings.columns:
        return postings
    used = [r["b"] for r in qpost.select(bucket_of("cid").alias("b")).distinct().collect()]  # BUCKETS numbers at most
    return postings.where(F.col("bucket").isin(sorted(used))) if len(used) < BUCKETS else postings


def row_bytes(df: DataFrame) -> Column:
    """About the bytes of a row: 8 a value, an array's elements and a string's bytes counted."""
    size = F.lit(8 * len(df.columns))
    for name, kind in df.dtypes:
        c = F.col(f"`{name}`")
        if kind.startswith("array"):
            size = size + F.coalesce(8 * F.greatest(F.size(c), F.lit(0)), F.lit(0))
        elif kind in ("string", "binary"):
            size = size + F.coalesce(F.octet_length(c), F.lit(0))
    return size


def penalty_value(penalty: str, postings: DataFrame, stats: DataFrame, qstat: DataFrame) -> int:
    """M. 'max_dim': one more than the largest count; 'dominating': one more than the most a piece and a query can add or lose."""
    if penalty in ("max_dim", "infinite"):
        return 1 + (postings.agg(F.max("n")).first()[0] or 0)
    if penalty == "dominating":
        return 1 + (stats.agg(F.max("n_segments")).first()[0] or 0) + (qstat.agg(F.max("t")).first()[0] or 0)
    return 0


def score_dense(sig: Column, qsig: Column, m: Column | int, mismatch: bool = True) -> Column:
    """Score of two arrays of counts."""
    m = F.lit(m) if isinstance(m, int) else m
    unused = -F.lit(1) if mismatch else F.lit(0)
    cell = F.zip_with(sig, qsig, lambda n, q: F.when(q == 0, unused * n).when(n >= q, q).otherwise(-m))
    return F.aggregate(cell, F.lit(0).cast("long"), lambda a, x: a + x)


def query_stats(qpost: DataFrame) -> DataFrame:
    """(query_id, version, t, dims): a query's segments and used dimensions."""
    return qpost.groupBy(*KEY).agg(F.sum("q").cast("long").alias("t"), F.count(F.lit(1)).alias("dims"))


def uncovered(penalty: str, m: int) -> Column:
    """What an uncovered used dimension costs."""
    return {"shortfall": F.col("q") - F.col("n"), "query": F.col("q"), "zero": F.lit(0)}.get(penalty, F.lit(m)).cast("long")


def score_sparse(postings: DataFrame, stats: DataFrame, qpost: DataFrame, penalty: str = "max_dim", mismatch: bool = True, m: int | None = None, qstat: DataFrame | None = None, small: bool | None = None) -> DataFrame:
    """(query_id, version, piece_id, score, covered, dims) of the pieces that share a dimension with the query.

    The query side is broadcast where its rows were counted to be few (small: the caller has counted); otherwise the
    planner joins on cid.
    'infinite' keeps only pieces that cover every used dimension.
    """
    qstat = query_stats(qpost) if qstat is None else qstat
    m = penalty_value(penalty, postings, stats, qstat) if m is None else m
    if small is None:
        small = (qpost.agg(F.sum(row_bytes(qpost))).first()[0] or 0) <= FEW_BYTES
    near = F.broadcast if small else (lambda df: df)  # qstat has a row for some rows of qpost
    hit = own_buckets(postings, qpost).join(near(qpost), "cid")
    covers = F.col("n") >= F.col("q")
    cost = uncovered(penalty, m)
    # what a used dimension adds against having no posting at all, where it would cost `none`
    none = {"shortfall": F.col("q"), "query": F.col("q"), "zero": F.lit(0)}.get(penalty, F.lit(m)).cast("long")
    gain = F.when(covers, F.col("q").cast("long")).otherwise(-cost) + none + (F.col("n").cast("long") if mismatch else F.lit(0))
    part = hit.groupBy(*KEY, "piece_id").agg(F.sum(gain).alias("gain"), F.sum(covers.cast("long")).alias("covered"))
    base = {"shortfall": F.col("t"), "query": F.col("t"), "zero": F.lit(0)}.get(penalty, F.col("dims") * F.lit(m))
    out = part.join(near(qstat), list(KEY)).join(stats.select("piece_id", "n_segments"), "piece_id")
    score = F.col("gain") - base - (F.col("n_segments") if mismatch else F.lit(0))
    out = out.select(*KEY, "piece_id", score.cast("long").alias("score"), "covered", "dims")
    return out.where("covered = dims") if penalty == "infinite" else out


def backfill(scored: DataFrame, stats: DataFrame, qstat: DataFrame, k: int, m: int, penalty: str = "max_dim", mismatch: bool = True) -> DataFrame:
    """Adds, to queries with fewer than k scored pieces, the best pieces that share no dimension with them.

    Such a piece scores -T - M |U|, so only the k + (scored pieces) shortest pieces of all can be needed: k * 2 rows.
    """
    have = scored.groupBy(*KEY).agg(F.count(F.lit(1)).alias("have"))
    need = qstat.join(have, list(KEY), "left").fillna(0, ["have"]).where(F.col("have") < k)
    shortest = stats.orderBy("n_segments", "piece_id").limit(2 * k) if mismatch else stats.orderBy("piece_id").limit(2 * k)
    base = {"shortfall": F.col("t"), "query": F.col("t"), "zero": F.lit(0)}.get(penalty, F.col("dims") * F.lit(m))
    more = need.crossJoin(F.broadcast(shortest)).select(*KEY, "piece_id", (-base - (F.col("n_segments") if mismatch else F.lit(0))).cast("long").alias("score"), F.lit(0).cast("long").alias("covered"), "dims")
    more = more.join(scored, [*KEY, "piece_id"], "left_anti")
    return scored.unionByName(more)


def few(df: DataFrame, most: int = FEW_BYTES) -> DataFrame:
    """Broadcast after its bytes were added up; a larger side is left to the planner (shuffled join on the same key).

    df is kept for the join, so the plan behind it runs once.
    """
    kept = df.persist()
    if (kept.agg(F.sum(row_bytes(kept))).first()[0] or 0) <= most:
        return F.broadcast(kept)
    kept.unpersist()
    return df


def rank_topk(scored: DataFrame, k: int, keys: tuple[str, ...] = ("query_id",), ascending: bool = False) -> DataFrame:
    """Rows with rank <= k in each key; ties by piece_id. Spark cuts to k a task before it shuffles."""
    order = F.col("score").asc() if ascending else F.col("score").desc()
    w = Window.partitionBy(*keys).orderBy(order, F.col("piece_id").asc())
    return scored.withColumn("rank", F.row_number().over(w)).where(F.col("rank") <= k)


def dominates(postings: DataFrame, qpost: DataFrame, qstat: DataFrame, eps: int = 0, max_violations: int = 0) -> DataFrame:
    """(query_id, version, piece_id) of pieces that fall short by more than eps in at most max_violations dimensions (relational division).

    qpost with a column `of`: a dimension is met by the sum of a piece's counts in all clusters listed for it.
    """
    enough = F.col("n") + eps >= F.col("q")
    loose = "of" in qpost.columns
    own = qpost.select(*KEY, F.col("of").alias("cid"), "q").distinct() if loose else qpost
    # a dimension with q <= eps is met by pieces without a posting, too
    free = few(own.groupBy(*KEY).agg(F.sum((F.col("q") <= eps).cast("long")).alias("free"), F.count(F.lit(1)).alias("dims")))
    hit = own_buckets(postings, qpost).join(few(qpost), "cid")
    if loose:
        hit = hit.groupBy(*KEY, "piece_id", "of").agg(F.sum("n").alias("n"), F.first("q").alias("q"))
    met = hit.groupBy(*KEY, "piece_id").agg(F.sum((enough & (F.col("q") > eps)).cast("long")).alias("met"))
    return met.join(free, list(KEY)).where(F.col("met") + F.col("free") + max_violations >= F.col("dims")).select(*KEY, "piece_id")
