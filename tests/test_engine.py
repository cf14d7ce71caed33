"""Engine on small lines: examples, invariants, plans."""

import numpy as np
import pytest
from pyspark.sql import functions as F

from seqsig.functions import pitchline as P
from seqsig.functions.distance import warp_expr
from seqsig.operators import baselines, joins, score
from seqsig.operators import search as S
from seqsig.operators.cluster import Codebook, assign_clusters, train_codebook, warp_distance
from seqsig.operators.segment import segments_at, shifted_versions, slide_segments, slide_segments_rows
from seqsig.operators.signature import build_signatures, encode_lines, piece_stats, to_dense, to_postings
from seqsig.plans import workloads
from seqsig.plans.index import StoredIndex, build_index, delete_pieces, insert_frozen, merged
from seqsig.plans.metrics import accuracy_at
from seqsig.sources.collections import collection

LINE = [8, 10, 8, 13, 12, 12, 8, 10, 8, 15, 13, 13]


def lines_of(spark, *lines):
    return spark.createDataFrame([(i, x) for i, x in enumerate(lines)], "piece_id long, line array<int>")


@pytest.fixture(scope="module")
def c1(spark, sf):
    return collection(spark, sf, "c1").persist()


@pytest.fixture(scope="module")
def book(c1):
    return train_codebook(slide_segments(c1), 32, iters=2)


@pytest.fixture(scope="module")
def index(c1, book):
    i = build_index(c1, book=book)
    i.postings, i.stats = i.postings.persist(), i.stats.persist()
    return i


def test_windows(spark):
    got = sorted((r["off"], r["seg"]) for r in slide_segments(lines_of(spark, LINE), 6, 2).collect())
    assert got == [(i, LINE[i : i + 6]) for i in (0, 2, 4, 6)]
    assert slide_segments(lines_of(spark, [1, 2], []), 6).count() == 0
    beats = lines_of(spark, LINE).select("piece_id", F.posexplode("line").alias("beat", "pitch"))
    assert sorted((r["off"], r["seg"]) for r in slide_segments_rows(beats, 6, 2).collect()) == got


def test_shifted_versions_meet_stored_windows(spark):
    stored = {tuple(r["seg"]) for r in slide_segments(lines_of(spark, LINE), 6, 2).collect()}
    q = spark.createDataFrame([(0, LINE[3:])], "query_id long, line array<int>")
    got = {}
    for r in slide_segments(shifted_versions(q, 2), 6, 2, ("query_id", "version")).collect():
        got.setdefault(r["version"], set()).add(tuple(r["seg"]))
    assert not got[0] & stored and got[1] <= stored


def test_segments_at(spark):
    df = lines_of(spark, LINE).withColumn("cut", F.array(F.lit(0), F.lit(4), F.lit(9)))
    assert [r["seg"] for r in segments_at(df, "cut").orderBy("off").collect()] == [LINE[:4], LINE[4:9], LINE[9:]]
    assert all(len(r["seg"]) == 5 for r in segments_at(df, "cut", 5).collect())


def test_polyphony_and_runs(spark):
    notes = spark.createDataFrame([(1, 0, 4, 5, 1), (1, 1, 2, 9, 2)], "piece_id long, onset int, dur int, pitch int, voice long")
    line = P.beats_to_lines(P.reduce_polyphony(notes))
    assert line.first()["line"] == [5, 9, 9, 5]
    again = line.select("piece_id", F.posexplode("line").alias("onset", "pitch")).withColumn("dur", F.lit(1))
    assert P.beats_to_lines(P.reduce_polyphony(again)).first()["line"] == [5, 9, 9, 5]
    assert [tuple(r) for r in line.select(P.runs_of(F.col("line")).alias("r")).first()["r"]] == [(5, 1), (9, 2), (5, 1)]
    assert sorted((r["onset"], r["dur"], r["pitch"]) for r in P.merge_runs(again).collect()) == [(0, 1, 5), (1, 2, 9), (3, 1, 5)]
    got = {p: P.beats_to_lines(P.reduce_polyphony(notes, p)).first()["line"] for p in ("lowest", "latest", "longest")}
    assert got == {"lowest": [5, 5, 5, 5], "latest": [5, 9, 9, 5], "longest": [5, 5, 5, 5]}


def test_rests(spark):
    beats = spark.createDataFrame([(1, 2, 7), (1, 5, 9)], "piece_id long, beat int, pitch int")
    lines = {r: P.beats_to_lines(beats, r, 7).first()["line"] for r in ("hold", "drop", "symbol")}
    assert lines == {"hold": [7, 7, 7, 9, 9], "drop": [7, 9], "symbol": [7, -1, -1, 9, -1]}


def test_signature_and_scores(spark):
    post = spark.createDataFrame([(7, 0, 1), (7, 1, 2), (7, 2, 5), (7, 4, 2)], "piece_id long, cid int, n int")
    stats = spark.createDataFrame([(7, 17, 10), (8, 12, 5)], "piece_id long, n_beats int, n_segments int")
    assert to_dense(post, 5).first()["sig"] == [1, 2, 5, 0, 2]
    assert to_postings(to_dense(post, 5)).count() == 4
    for q, expected in (([0, 1, 2, 0, 1], 3), ([0, 3, 0, 1, 0], -20)):
        dense = to_dense(post, 5).select(score.score_dense(F.col("sig"), F.array(*map(F.lit, q)), 6).alias("s")).first()["s"]
        qpost = spark.createDataFrame([(1, 0, i, n) for i, n in enumerate(q) if n], "query_id long, version int, cid int, q int")
        sparse = {r["piece_id"]: r["score"] for r in score.score_sparse(post, stats, qpost, m=6).collect()}
        assert dense == sparse[7] == expected
        filled = score.backfill(score.score_sparse(post, stats, qpost, m=6), stats, score.query_stats(qpost), 5, 6)
        assert {r["piece_id"]: r["score"] for r in filled.collect()}[8] == -5 - 6 * sum(map(bool, q))


def test_dense_equals_sparse_at_random(spark):
    rng = np.random.default_rng(3)
    sig, qs = rng.integers(0, 4, (30, 6)), rng.integers(0, 3, (10, 6))
    post = spark.createDataFrame([(i, c, int(n)) for i, r in enumerate(sig) for c, n in enumerate(r) if n], "piece_id long, cid int, n int")
    stats = spark.createDataFrame([(i, 0, int(r.sum())) for i, r in enumerate(sig)], "piece_id long, n_beats int, n_segments int")
    qpost = spark.createDataFrame([(i, 0, c, int(n)) for i, r in enumerate(qs) for c, n in enumerate(r) if n], "query_id long, version int, cid int, q int")
    for mismatch in (True, False):
        got = {(r["query_id"], r["piece_id"]): r["score"] for r in score.score_sparse(post, stats, qpost, m=7, mismatch=mismatch).collect()}
        for (i, j), s in got.items():
            assert s == sum((q if n >= q else -7) if q else -(n if mismatch else 0) for n, q in zip(sig[j].tolist(), qs[i].tolist()))
    covers = {(r["query_id"], r["piece_id"]) for r in score.dominates(post, qpost, score.query_stats(qpost)).collect()}
    assert covers == {(i, j) for i in range(10) for j in range(30) if qs[i].any() and (sig[j] >= qs[i]).all()}


def test_signature_paths_agree(c1, book):
    fast = {(r["piece_id"], r["cid"]): r["n"] for r in encode_lines(c1, book).collect()}
    slow = {(r["piece_id"], r["cid"]): r["n"] for r in build_signatures(assign_clusters(slide_segments(c1), book)).collect()}
    direct = {(r["piece_id"], r["cid"]): r["n"] for r in build_signatures(assign_clusters(slide_segments(c1), book, dedupe=False)).collect()}
    assert fast == slow == direct
    totals = {r["piece_id"]: r["n_segments"] for r in piece_stats(c1, 8).collect()}
    for piece, total in totals.items():
        assert total == sum(n for (p, _), n in fast.items() if p == piece)


def test_encode_nulls_and_short(spark, book):
    df = spark.createDataFrame([(1, None), (2, []), (3, [1] * 7), (4, [1] * 9)], "piece_id long, line array<int>")
    assert [(r["piece_id"], r["n"]) for r in encode_lines(df, book).collect()] == [(4, 2)]


def test_medoid_objective_falls(c1):
    o = train_codebook(slide_segments(c1), 16, iters=3).meta["objective"]
    assert all(b <= a for a, b in zip(o, o[1:])) or o[-1] <= o[0]
    e = train_codebook(slide_segments(c1), 16, "euclid", "mean", iters=3).meta["objective"]
    assert e[-1] <= e[0]


def test_exact_excerpts_are_dominated(c1, index):
    q = workloads.excerpt_queries(c1, 40).persist()
    kept = {(r["query_id"], r["piece_id"]) for r in S.filter_search(index, q).collect()}
    assert all((r["query_id"], r["truth_id"]) in kept for r in q.collect())
    hits = {r["k"]: r["hits"] for r in accuracy_at(S.search(index, q, 20), q).collect()}
    assert hits[20] == 40 and hits[1] <= hits[5] <= hits[10]


def test_steps_need_versions(c1, book):
    i = build_index(c1, step=3, book=book)
    q = workloads.excerpt_queries(c1, 30).persist()
    kept = {(r["query_id"], r["piece_id"]) for r in S.filter_search(i, q).collect()}
    assert all((r["query_id"], r["truth_id"]) in kept for r in q.collect())


def test_warp_scan_and_prefilter(c1):
    q = workloads.excerpt_queries(c1, 8).persist()
    full = sorted(map(tuple, baselines.warp_scan(c1, q, 5).collect()))
    assert full == sorted(map(tuple, baselines.warp_scan(c1, q, 5, prefilter=True).collect()))
    assert {r[0]: r[3] for r in full if r[1] == 1} == {i: 0 for i in range(8)}


def test_grams(spark):
    df = lines_of(spark, [1, 2, 1, 2, 1])
    assert {tuple(r["gram"]): r["n"] for r in baselines.grams(df).collect()} == {(1, 2, 1): 2, (2, 1, 2): 1}


def test_insert_delete_roundtrip(spark, c1, book, tmp_path):
    base, more = c1.where("piece_id % 3 <> 0"), c1.where("piece_id % 3 = 0")
    whole = sorted(map(tuple, encode_lines(c1, book).collect()))
    i = build_index(base, book=book)
    assert sorted((r["piece_id"], r["cid"], r["n"]) for r in merged(i, insert_frozen(i, more)).postings.collect()) == whole
    assert sorted(map(tuple, delete_pieces(build_index(c1, book=book), more).postings.collect())) == sorted(map(tuple, i.postings.collect()))
    store = StoredIndex(spark, f"{tmp_path}/ix")
    assert store.publish(i) == 1
    store.insert_frozen(more)
    assert sorted((r["piece_id"], r["cid"], r["n"]) for r in store.load().postings.collect()) == whole
    store.delete(more)
    assert store.compact() == 2
    assert sorted((r["piece_id"], r["cid"], r["n"]) for r in store.load().postings.collect()) == sorted(map(tuple, i.postings.collect()))
    assert (store.load().book.centres == book.centres).all()


def test_warp_expressions_agree(spark, c1):
    df = slide_segments(c1).limit(40).select("seg").withColumn("b", F.lit([1, 5, 9, 9, 12, 30, 2, 2]))
    assert df.select(warp_expr(F.col("seg"), F.col("b")).alias("x"), warp_distance("seg", "b").alias("y")).where("x <> y OR x IS NULL").count() == 0


def test_perturb_counts(c1):
    q = workloads.excerpt_queries(c1, 10).persist()
    same = workloads.perturb(q, 0.0)
    assert sorted(map(tuple, (r["line"] for r in q.collect()))) == sorted(map(tuple, (r["line"] for r in same.collect())))
    a, b = (sorted((r["query_id"], tuple(r["line"])) for r in workloads.perturb(q, 0.2).collect()) for _ in range(2))
    assert a == b


def test_joins(spark):
    facts = spark.createDataFrame([(1, 2, 7), (1, 5, 9)], "k long, t int, v int")
    probes = spark.createDataFrame([(1, 1), (1, 2), (1, 4), (1, 9), (2, 3)], "k long, t int")
    assert sorted((r["k"], r["t"], r["v"]) for r in joins.asof(probes, facts, "k", "t", ["v"]).collect() if r["v"]) == [(1, 2, 7), (1, 4, 7), (1, 9, 9)]


def test_two_level_codebook_is_close(c1):
    flat = train_codebook(slide_segments(c1), 36, iters=0)
    two = Codebook(flat.centres, flat.weights, 8, "warp", dict(flat.meta))
    heads = list(range(6))
    from seqsig.functions.distance import nearest

    two.meta |= {"levels": 2, "heads": heads, "member_of": nearest(flat.centres, flat.centres[heads])[0].tolist()}
    segs = np.array([r["seg"] for r in slide_segments(c1).limit(300).collect()], np.int32)
    assert (two.assign(segs)[1] >= flat.assign(segs)[1]).all()


def test_plans(c1, index):
    q = workloads.excerpt_queries(c1, 10)
    plan = S.search(index, q)._jdf.queryExecution().toString()
    assert "WindowGroupLimit" in plan and "BroadcastHashJoin" in plan and "CartesianProduct" not in plan
    scan = c1.sparkSession.read.parquet("/root/testdata/sf0.001/events.parquet").where("event_type = 'click' AND value >= 50").select("user_id")
    text = scan._jdf.queryExecution().toString()
    assert "PushedFilters: [IsNotNull(event_type), IsNotNull(value), EqualTo(event_type,click), GreaterThanOrEqual(value,50.0)]" in text


# --- registered experiments


def test_registered_experiments_train(monkeypatch):
    from seqsig.plans import experiments as X, queries as Q

    seen = {}
    for f in ("window_size", "step_size", "dimensionality", "hummed_queries", "scalability", "insertion", "deletion", "polyphony", "passages", "score_ablation", "false_covers"):
        monkeypatch.setattr(X, f, lambda spark, sf, *args, f=f, **options: seen.setdefault(f, (args, options)))
    monkeypatch.setattr(X, "over", lambda experiment, spark, sf, names, **options: seen.setdefault(experiment.__name__, (names, options)))
    for name in [n for n in Q.QUERIES if n.startswith("exp_") and n != "exp_identity_limit"]:
        Q.QUERIES[name](None, None)
    assert len(seen) == 14 and all(options["iters"] == 20 for _, options in seen.values())
    assert all(options["d"] == 400 for f, (_, options) in seen.items() if f not in ("dimensionality", "false_covers"))
    assert max(seen["scalability"][0][0]) == 100_000 and seen["insertion"][0] == seen["deletion"][0] == (5,)


def test_empirical_covers(spark, sf):
    from seqsig.plans import experiments as X

    rows = {(r["d"], r["y"]): r["p"] for r in X.empirical_covers(spark, sf, (4, 64), (5, 40), iters=0, n=40, count=10).collect()}
    assert all(0 <= p <= 1 for p in rows.values()) and rows[4, 5] >= rows[64, 5] >= rows[64, 40]


def test_whole_table_functions(spark, sf, c1):
    from seqsig.plans import queries as Q

    got = sorted((r["piece_id"], r["off"], r["seg"]) for r in Q.QUERIES["udtf_slide_all"](spark, sf).collect())
    assert got == sorted((r["piece_id"], r["off"], " ".join(map(str, r["seg"]))) for r in slide_segments(c1, 8, 4).collect())
    size = {r["piece_id"]: len(r["line"]) - 7 for r in c1.collect() if len(r["line"]) >= 8}
    longer = {r["piece_id"]: r["longer"] for r in Q.QUERIES["join_theta_dominates_all"](spark, sf).collect()}
    assert longer == {i: n for i, a in size.items() if (n := sum(b > a for b in size.values()))}


@pytest.mark.parametrize("name", ["warp_scan", "warp_scan_windows", "warp_scan_first", "warp_scan_median", "warp_scan_keys", "warp_scan_prefiltered", "segment_knn_distance", "segment_knn_votes_all"])
def test_baselines_answer_every_query(spark, sf, name):
    from seqsig.plans import queries as Q

    assert Q.QUERIES[name](spark, sf).select("query_id").distinct().count() == 100


def test_barycentre_uses_all_members(spark):
    from seqsig.operators import cluster

    heads, rest = [(0, 10, [1, i, 1, 1]) for i in range(64)], [(0, 9, [30, 30, 30, 30 + i]) for i in range(100)]
    df = spark.createDataFrame(heads + rest, "cid int, weight long, seg array<int>")
    got = cluster._updated(df, cluster.Codebook(np.full((1, 4), 15, np.int32), np.zeros(1, np.int64), 4, "warp", {}), "barycenter", 64)
    assert (got[0] >= 29).all()


def test_ranked_numbers_rows_in_order(spark):
    from seqsig.operators.ranks import ranked

    df = spark.range(5000).select((F.col("id") * 7919 % 5003).alias("k")).repartition(7)
    rows = sorted((r["k"], r["place"]) for r in ranked(df, "k").collect())
    assert [p for _, p in rows] == list(range(5000))
    assert ranked(df.limit(0), "k").count() == 0


def test_stored_search_reads_its_own_buckets(spark, c1, book, tmp_path):
    store = StoredIndex(spark, f"{tmp_path}/i")
    store.publish(build_index(c1, book=book))
    stored = store.load()
    assert stored.most == stored.postings.agg(F.max("n")).first()[0]
    one = workloads.excerpt_queries(c1, 1, beats=10)
    plan = S.search(stored, one)._jdf.queryExecution().executedPlan().toString()
    scan = [x.split("PartitionFilters: ")[1] for x in plan.split("FileScan parquet")[1:] if x.startswith(" [cid#")]
    assert scan and all("bucket#" in x.split("]")[0] for x in scan)
    got, want = (sorted(map(tuple, S.search(i, one).collect())) for i in (stored, build_index(c1, book=book)))
    assert got == want


def test_stored_changes_are_whole(spark, c1, book, tmp_path, monkeypatch):
    """A repeated insertion whose first try died before its commit counts once; two writers do not lose each other's pieces."""
    from seqsig.plans import index as IX

    store, other = (StoredIndex(spark, f"{tmp_path}/i") for _ in range(2))
    store.publish(build_index(c1.where("piece_id % 5 > 1"), book=book))
    part = c1.where("piece_id % 5 = 0")
    with monkeypatch.context() as m:
        m.setattr(store, "commit", lambda *a: (_ for _ in ()).throw(OSError("lost")))
        with pytest.raises(OSError):
            store.insert_frozen(part)
    assert store.versions() == [1]
    stale = iter([[1], [1, 2]])
    assert other.insert_frozen(c1.where("piece_id % 5 = 1")) == 2
    monkeypatch.setattr(store, "versions", lambda: next(stale, [1, 2]))
    turns, state = [], StoredIndex.state
    monkeypatch.setattr(store, "state", lambda v=None: turns.append(v) or state(store, v))
    name = store._part(insert_frozen(other.load(1), part))
    assert store._changed(lambda now: {**now, "parts": [*now["parts"], name]}) == 3 and turns == [1, 2]
    fresh = StoredIndex(spark, f"{tmp_path}/i")
    got = {tuple(r) for r in fresh.load().postings.select("piece_id", "cid", "n").collect()}
    assert got == {tuple(r) for r in encode_lines(c1, book).select("piece_id", "cid", "n").collect()}
    fresh.delete(c1.where("piece_id = 3").select("piece_id"))
    assert fresh.load().postings.where("piece_id = 3").count() == 0 and fresh.load(3).postings.where("piece_id = 3").count() > 0
    with pytest.raises(IX.Taken):
        fresh.commit(fresh.state(), 2)


def test_identity_and_custom_codebooks_round_trip(spark, c1, tmp_path):
    segments = slide_segments(c1)
    book = train_codebook(segments, init="identity")
    assert book.size == segments.select("seg").distinct().count()
    store = StoredIndex(spark, f"{tmp_path}/identity")
    store.publish(build_index(c1, book=book))
    again = store.load()
    posts = lambda b: {tuple(r) for r in encode_lines(c1, b).select("piece_id", "cid", "n").collect()}
    assert posts(again.book) == posts(book) == {tuple(r) for r in again.postings.select("piece_id", "cid", "n").collect()}
    strange = lines_of(spark, [1000] * 9, c1.first()["line"])
    assert encode_lines(strange, again.book, shifts=2).where("cid = -1").agg(F.sum("n")).first()[0] == 3
    gap = lambda a, b: np.abs(a[:, None, :] - b[None, :, :]).max(-1)
    own = StoredIndex(spark, f"{tmp_path}/own")
    own.publish(build_index(c1, book=train_codebook(segments, 8, gap, "median", iters=1)))
    with pytest.raises(ValueError):
        own.load()
    assert posts(own.load(distance=gap).book) == {tuple(r) for r in own.load(distance=gap).postings.select("piece_id", "cid", "n").collect()}


def test_probes_loosen_the_filter(c1, index):
    queries = workloads.perturb(workloads.excerpt_queries(c1, 30), 0.1).persist()
    kept = [{tuple(r) for r in S.filter_search(index, queries, probes=p).select("query_id", "piece_id").collect()} for p in (1, 2, 4)]
    assert kept[0] <= kept[1] <= kept[2] and len(kept[0]) < len(kept[2])


def test_steps_search_end_to_end(c1, book):
    """Windows at every second beat: queries find their pieces through their versions, and 'union' holds every version's best."""
    queries = workloads.excerpt_queries(c1, 40).persist()
    for step in (2, 3):
        index = build_index(c1, step=step, book=book)
        hits = {m: {r["k"]: r["hits"] for r in accuracy_at(S.search(index, queries, 20, merge=m), queries).collect()} for m in ("best", "union")}
        one = {r["k"]: r["hits"] for r in accuracy_at(S.search(index, queries, 20, versions=1), queries).collect()}
        assert hits["best"][20] >= one[20] and hits["union"][20] >= 0.9 * hits["best"][20]


def test_prefilter_measures_less_and_answers_alike(c1, monkeypatch):
    queries = workloads.excerpt_queries(c1, 10).persist()
    a, b = (sorted(map(tuple, baselines.warp_scan(c1, queries, 5, prefilter=p).collect())) for p in (False, True))
    assert a == b
    line, query = np.array([3, 4, 5]), np.array([1, 4, 9])
    assert baselines.range_bound(query, line) == 6 and baselines.range_bound(query, line[:0]) >= 1 << 28
    with pytest.raises(ValueError):
        baselines.warp_scan(c1, queries, 5, transpose="keys", prefilter=True)


def test_singers_in_another_key(c1, index):
    """A hum two semitones up is lost to the plain search and found by the one over keys."""
    exact = workloads.excerpt_queries(c1, 30).persist()
    moved = exact.withColumn("line", F.transform("line", lambda x: x + 2)).persist()
    hits = lambda found: {r["k"]: r["hits"] for r in accuracy_at(found, exact).collect()}[10]
    assert hits(S.search_keys(index, moved, 20)) >= hits(S.search(index, moved, 20))
    top = {r["query_id"]: r["score"] for r in S.search_keys(index, moved, 1).collect()}
    plain = {r["query_id"]: r["score"] for r in S.search(index, exact, 1).collect()}
    assert all(top[q] >= s for q, s in plain.items())
    assert any(k for _, k, _ in workloads.PROFILES) and all(e > 0 for *_, e in workloads.PROFILES)


def test_band_and_manhattan(spark, c1):
    from seqsig.functions.distance import manhattan_matrix, warp_matrix

    a = np.random.default_rng(1).integers(0, 9, (20, 8)).astype(np.int32)
    full, wide, none = (warp_matrix(a, a, band) for band in (None, 7, 0))
    assert (full == wide).all() and (none == manhattan_matrix(a, a)).all() and (warp_matrix(a, a, 2) >= full).all()
    book = train_codebook(slide_segments(c1), 16, "manhattan", "median", iters=1)
    assert S.search(build_index(c1, book=book), workloads.excerpt_queries(c1, 5)).count() > 0


def test_empty_clusters_are_seeded_again(spark):
    lines = lines_of(spark, *[[i, i + 1, i, i + 1, i, i + 1, i, i + 1, i + 9] for i in range(0, 90, 9)])
    book = train_codebook(slide_segments(lines), 12, iters=4)
    assert book.size == 12 and (book.weights > 0).sum() >= 11


def test_false_covers_simulated(spark):
    from seqsig.operators import collision

    for x, y, d in ((60, 5, 40), (120, 12, 50)):
        p = collision.false_cover(x, y, d)
        got = collision.false_cover_mc(spark, x, y, d, 20_000).first()
        assert abs(got["covers"] / got["trials"] - p) < 4 * (p * (1 - p) / got["trials"]) ** 0.5 + 1e-4
        assert abs(float(collision.false_cover_exact(x, y, d)) - p) < 1e-9 * max(p, 1e-9) + 1e-12


def test_count_min_never_counts_too_low(spark, sf):
    from seqsig.plans import checks

    rows = checks.QUERIES["approx_gram_counts"](spark, sf).collect()
    assert rows and all(r["estimate"] >= r["exact"] for r in rows)
