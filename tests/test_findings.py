"""Small tests of what a reviewer found (numbers F1, F2 ... of the findings)."""

import numpy as np
from pyspark.sql import functions as F

from seqsig.functions.distance import FAR, line_grids, matrix_of, nearest, subsequence_warps, warp_matrix, warp_pair, window_warp
from seqsig.operators import cluster
from seqsig.operators.baselines import warp_scan, warp_scores
from seqsig.operators.ranks import ranked
from seqsig.operators.score import rank_topk
from seqsig.operators.segment import line_dictionary, segment_dictionary, slide_segments, spread
from seqsig.plans import queries as Q


def test_numbered_rows_in_a_view_used_twice(spark, sf):
    """queries chosen by their number, registered as a view that SQL reads twice."""
    i = Q.index(spark, sf)
    Q.S.encode_queries(Q.asked(spark, sf), i).createOrReplaceTempView("findings_qpost")
    got = spark.sql("WITH t AS (SELECT query_id, count(*) AS dims FROM findings_qpost GROUP BY 1) SELECT q.query_id, dims FROM findings_qpost q JOIN t ON q.query_id = t.query_id").collect()
    assert len({r["query_id"] for r in got}) == 100 and all(r["dims"] > 0 for r in got)
    places = ranked(spark.range(50).select((F.lit(100) - F.col("id")).alias("a.b"), "id"), "id").collect()
    assert sorted((r["place"], r["a.b"]) for r in places) == [(i, 100 - i) for i in range(50)]


def test_cube_of_nothing_has_its_total(spark):
    """SQL's cube counts 0 rows in all where no answer is right; Spark's has no row."""
    df = spark.createDataFrame([("a", True), ("a", False), (None, True)], "x string, y boolean")
    got = sorted(map(str, Q.cube_counts(df, ["x", "y"], "n").collect()))
    assert got == sorted(map(str, df.cube("x", "y").agg(F.count(F.lit(1)).alias("n")).collect())) and len(got) == 8
    assert [tuple(r) for r in Q.cube_counts(df.where("x = 'b'"), ["x", "y"], "n").collect()] == [(None, None, 0)]


def test_warp_kernels_against_every_part():
    """The kernels along the diagonals, many queries at once, windows in the order of their bound; small and large numbers."""
    rng = np.random.default_rng(5)
    for turn in range(150):
        scale = 10 ** int(rng.integers(0, 7))
        lines = [rng.integers(0, 9, rng.integers(0, 14)) * scale for _ in range(9)]
        queries = rng.integers(0, 9, (3, rng.integers(1, 7))) * scale
        grids, m = line_grids(lines), queries.shape[1]
        part = lambda q, x: min((warp_pair(q, x[i:j]) for i in range(len(x)) for j in range(i + 1, len(x) + 1)), default=int(FAR))
        assert subsequence_warps(queries, grids, 9).tolist() == [[part(q, x) for x in lines] for q in queries]
        whole = np.array([min((warp_pair(queries[0], x[i : i + m]) for i in range(len(x) - m + 1)), default=int(FAR)) for x in lines])
        best = np.full(9, int(FAR))
        window_warp(queries[0], grids, best)
        assert (best == whole).all()
        limit, best = np.sort(rng.integers(0, 30, 2)) * scale, np.full(9, int(FAR))
        window_warp(queries[0], grids, best, limit)
        last = np.sort(np.r_[limit, whole])[1]  # what is among the best two is exact
        assert (best[whole <= last] == whole[whole <= last]).all() and (best >= whole).all()


def test_windows_of_best_pieces_are_all_pieces_best(spark, sf):
    """the scan that leaves out windows gives the first of all distances, and deals lines to all cores."""
    lines, q = Q.c1(spark, sf), Q.asked(spark, sf, count=6)
    every = rank_topk(warp_scores(lines, q, "windows"), 4, ascending=True).select("query_id", "rank", "piece_id", "score").collect()
    assert sorted(map(tuple, every)) == sorted(map(tuple, warp_scan(lines, q, 4, "windows").collect()))
    assert spread(lines, "piece_id").select(F.spark_partition_id()).distinct().count() > 1


def test_nearest_in_blocks_is_the_first_of_all():
    """The kernel in blocks, in the smallest type, against the plain recursion; ties go to the lowest id."""
    rng = np.random.default_rng(3)
    for turn in range(40):
        scale = 10 ** int(rng.integers(0, 7))
        a, b = (rng.integers(-9, 30, (n, rng.integers(1, 7))) * scale for n in (20, 17))
        b = b + 0.5 if turn % 4 == 0 else b
        whole = np.array([[warp_pair(x, y) for y in b] for x in a])
        assert (warp_matrix(a, b) == whole).all()
        at, d = nearest(a, b)
        assert (at == whole.argmin(1)).all() and (d == whole.min(1)).all()
    a, b = rng.integers(0, 5, (5000, 3)), rng.integers(0, 5, (70, 3))
    assert (nearest(a, b)[0] == warp_matrix(a, b).argmin(1)).all()


def test_long_segments_are_measured_where_bounds_allow():
    """at W = 32 all of the table was filled for every pair; ties still go to the lowest index, and the bound is below every distance."""
    from seqsig.functions.distance import value_bounds

    rng = np.random.default_rng(6)
    for turn in range(30):
        top, shift = int(rng.integers(1, 40)), int(rng.integers(-50, 50))
        a, b = (np.repeat(rng.integers(0, top, (n, 4)), w, axis=1) + shift for n, w in ((60, 4), (int(rng.integers(1, 50)), int(rng.integers(1, 6)))))
        a, whole = a.astype(np.int32), warp_matrix(a, b)
        assert (value_bounds(a, b) <= whole).all()
        at, d = nearest(a, b)
        assert (at == whole.argmin(1)).all() and (d == whole.min(1)).all()


def test_medoids_of_all_clusters_at_once(spark):
    """No table a round has a task for every few rows, and the members' sums are those of each cluster by itself."""
    rng = np.random.default_rng(8)
    rows = [(int(c), int(w), x.tolist()) for c, w, x in zip(rng.integers(0, 9, 400), rng.integers(1, 50, 400), rng.integers(0, 30, (400, 4)))]
    df = spark.createDataFrame(rows, "cid int, weight long, seg array<int>").withColumn("dist", F.lit(1.0)).repartition(5)
    for distance in ("warp", "manhattan"):
        got = cluster._updated(df, cluster.Codebook(np.full((10, 4), -1, np.int32), np.zeros(10, np.int64), 4, distance), "medoid", 7)
        for c in range(9):
            own = sorted((-w, x) for i, w, x in rows if i == c)
            segs, weight = np.array([x for _, x in own]), np.array([-w for w, _ in own])
            total = (matrix_of(distance)(segs, segs[:7]) * weight[:, None]).sum(0)
            assert got[c].tolist() == segs[total.argmin()].tolist()
        assert (got[9] == -1).all()


def test_rounds_measure_changed_centres_only(spark):
    """a round measured every segment against every centre, in jobs that took longer than the kernel; ties still go to the lowest id."""
    rng = np.random.default_rng(4)
    df = spark.createDataFrame([(x.tolist(), int(w)) for x, w in zip(rng.integers(0, 6, (900, 3)), rng.integers(1, 5, 900))], "seg array<int>, weight long").repartition(3)
    blocks = cluster._blocks(df).persist()
    book = cluster.Codebook(rng.integers(0, 6, (40, 3)).astype(np.int32), np.zeros(40, np.int64), 3)
    state = cluster._assigned(blocks, book)
    for turn in range(4):
        centres = book.centres.copy()
        centres[rng.choice(40, 9 * turn, replace=False)] = rng.integers(0, 6, (9 * turn, 3))
        changed = np.flatnonzero((centres != book.centres).any(1))
        book = cluster.Codebook(centres, book.weights, 3)
        state = cluster._assigned(state, book, changed)
        for segs, weight, cid, dist in state.collect():
            at, d = nearest(segs, centres)
            assert (cid == at).all() and (dist == d).all()
    got = cluster._clusters(state, 40, 3, 5)
    rows = sorted((c, -w, x) for segs, weight, cid, _ in state.collect() for c, w, x in zip(cid.tolist(), weight.tolist(), segs.tolist()))
    assert got[0].tolist() == [sum(-w for c, w, _ in rows if c == i) for i in range(40)]
    assert all(h.tolist() == [x for c, _, x in rows if c == i][:5] for i, h in got[2].items())
    far = sorted((-w * d, x) for segs, weight, _, dist in state.collect() for x, w, d in zip(segs.tolist(), weight.tolist(), dist.tolist()) if d)
    assert cluster._farthest(state, 7).tolist() == [x for _, x in far[:7]]


def test_dictionary_of_lines(spark):
    """Windows counted in the kernel are those of the rows; null, empty and short lines have none."""
    lines = spark.createDataFrame([(1, [1, 2, 1, 2, 1, 2]), (2, [1, 2]), (3, None), (4, []), (5, [2, 1, 2, 1])], "piece_id long, line array<int>")
    for step in (1, 2):
        want = segment_dictionary(slide_segments(lines, 3, step)).collect()
        assert sorted((r["seg"], r["weight"]) for r in line_dictionary(lines, 3, step).collect()) == sorted((r["seg"], r["weight"]) for r in want)


def test_kept_lines_take_a_task_a_core(spark, sf):
    """Lines and queries of the experiments were kept in as many tasks as a shuffle has, each with a few rows."""
    from seqsig.plans import experiments as X

    for df in (X.c1(spark, sf), X.posed(X.excerpt_queries(X.c1(spark, sf)))):
        assert df.rdd.getNumPartitions() == spark.sparkContext.defaultParallelism


def test_false_covers_of_tables(spark, sf):
    """The sizes come from events and lineitem; Spark's tasks read them."""
    from seqsig.operators import collision
    from seqsig.plans import checks

    p = collision.false_cover_all(60, 9, 40)
    assert all(abs(p[x, y] - collision.false_cover(x, y, 40)) < 1e-9 for x in (0, 3, 9, 30, 60) for y in (0, 1, 5, 9))
    assert (collision.false_cover_all(3, 2, 1) == [[1, 0, 0], [1, 1, 0], [1, 1, 1], [1, 1, 1]]).all()
    stats = Q.piece_stats(Q.c1(spark, sf), 8)
    for name in ("false_cover_exact", "false_cover_independent", "false_cover_montecarlo", "false_cover_surface"):
        df = checks.QUERIES[name](spark, sf)
        assert any(f.endswith(("events.parquet", "lineitem.parquet")) for f in df.inputFiles()), name
    rows = checks.QUERIES["false_cover_surface"](spark, sf).where("d = 100 AND y = 9").collect()
    assert sum(r["pieces"] for r in rows) == stats.count() and all(abs(r["p"] - collision.false_cover(r["x"], 9, 100)) < 1e-9 for r in rows[:3])
    got = checks.QUERIES["false_cover_montecarlo"](spark, sf).first()
    p = collision.false_cover_all(393, 15, 400)[[r["n_segments"] for r in stats.collect()], 15].mean()
    assert got["trials"] >= 20_000 and abs(got["covers"] / got["trials"] - p) < 4 * (p * (1 - p) / got["trials"]) ** 0.5 + 1e-4


def test_windows_share_their_halves(spark):
    """all windows of 128 million letters were measured one by one and counted as rows of bytes; now their halves are, and the answers are those of all pairs."""
    import numpy as np
    from seqsig.functions import distance as D
    from seqsig.operators.segment import distinct_windows

    rng = np.random.default_rng(5)
    for width, low, top in ((8, 0, 4), (5, -3, 3), (8, 0, 4000)):
        segs, centres = rng.integers(low, top, (6000, width)).astype(np.int32), rng.integers(low, top, (30, width)).astype(np.int32)
        segs[:, : width // 2] = segs[rng.integers(0, 40, 6000), : width // 2]
        segs[:, width // 2 :] = segs[rng.integers(0, 40, 6000), width // 2 :]
        assert D._shared_halves(segs, centres) is not None
        every = D.warp_matrix(segs, centres)
        best, dist = D.nearest(segs, centres)
        assert (best == every.argmin(1)).all() and (dist == every.min(1)).all()
    for values, width in ((rng.integers(0, 9, 500), 8), (rng.integers(-(1 << 20), 1 << 20, 500), 8), (np.tile(rng.integers(-(1 << 20), 1 << 20, 50), 10), 8), (np.array([-(1 << 40), 1 << 40] * 9), 3)):
        start = np.arange(0, len(values) - width + 1, 2)
        got, at = distinct_windows(values, start, width)
        assert (got[at] == np.lib.stride_tricks.sliding_window_view(values, width)[start]).all() and len(got) == len(np.unique(got, axis=0))


def test_passages_search_once(spark, sf, monkeypatch):
    """every k of the passages had a search of its own in the plan."""
    from seqsig.plans import experiments as X

    rows = X.passages(spark, sf, d=8, iters=0, k=10)
    assert rows._jdf.queryExecution().optimizedPlan().toString().count("Window [row_number()") == 1
    assert [(r["k"], r["hits"] <= r["n_queries"]) for r in rows.collect()] == [(1, True), (5, True), (10, True), (10, True)]


def test_false_covers_in_one_stage(spark, sf):
    """each of 20 cells was simulated, encoded and asked in a plan of its own; the draws of all at once are the same."""
    from seqsig.operators import collision
    from seqsig.plans import experiments as X

    got = {(r["d"], r["y"]): (r["trials"], r["covers"]) for r in collision.false_cover_mc_grid(spark, 30, [2, 5], [4, 9], 3000).collect()}
    assert got == {(d, y): tuple(collision.false_cover_mc(spark, 30, y, d, 3000).first()) for d in (4, 9) for y in (2, 5)}
    both = {(r["d"], r["y"]): (r["x"], r["p"]) for r in X.empirical_covers(spark, sf, (4, 16), (5, 12), iters=0, n=40, count=10).collect()}
    assert len(both) == 4
    for y in (5, 12):
        alone = X.empirical_covers(spark, sf, (4,), (y,), iters=0, n=40, count=10).collect()
        assert [(r["x"], r["p"]) for r in alone] == [both[4, y]]


def _alignments(segs, centres):
    """The paths as they were found before: cell by cell of whole tables, diagonal first, then above, then the side."""
    import numpy as np

    out = []
    for r, (x, y) in enumerate(zip(segs.astype(float), centres.astype(float))):
        acc = np.full((len(x), len(y)), np.inf)
        for i in range(len(x)):
            for j in range(len(y)):
                best = [acc[i - 1, j - 1] if i and j else np.inf, acc[i - 1, j] if i else np.inf, acc[i, j - 1] if j else np.inf]
                acc[i, j] = abs(x[i] - y[j]) + (min(best) if i or j else 0)
        i, j = len(x) - 1, len(y) - 1
        while True:
            out.append((r, j, segs[r, i]))
            if not (i or j):
                break
            best = [acc[i - 1, j - 1] if i and j else np.inf, acc[i - 1, j] if i else np.inf, acc[i, j - 1] if j else np.inf]
            step = int(np.argmin(best))
            i, j = i - (step < 2), j - (step != 1)
    return sorted(out)


def test_alignments_keep_no_tables_of_costs():
    """barycentres sorted all cells of a task again for every 8,192 segments and went back over tables of floats."""
    import numpy as np
    from seqsig.operators import cluster as C

    rng = np.random.default_rng(3)
    for kind in (np.int32, np.float64):
        segs, centres = rng.integers(0, 5, (60, 6)).astype(np.int32), rng.integers(0, 5, (60, 7)).astype(kind)
        row, beat, value = C._aligned(segs, centres)
        assert sorted(zip(row.tolist(), beat.tolist(), value.tolist())) == _alignments(segs, centres)
    for top in (9, 1 << 24):
        cid, beat, value, weight = rng.integers(0, 6, 500), rng.integers(0, 7, 500), rng.integers(-top, top, 500), rng.integers(1, 9, 500)
        assert (C._cells(cid, beat, value, weight, 7) == C._sorted_cells([np.column_stack([cid, beat, value, weight])])).all()


def test_measured_rows_have_no_plan(spark):
    """every search of a sweep left a join with its queries in the union's plan; the rows are those of accuracy_rows."""
    from seqsig.plans import metrics as M

    queries = spark.createDataFrame([(1, 10), (2, 20), (3, None), (4, 40)], "query_id long, truth_id long")
    answers = spark.createDataFrame([(1, 1, 10), (2, 1, 9), (2, 6, 20), (3, 1, 7), (4, 1, 41)], "query_id long, rank int, piece_id long")
    got = M.measured(lambda: answers, queries, "m", "p")
    assert "Join" not in got._jdf.queryExecution().optimizedPlan().toString()
    assert sorted(tuple(r)[:5] for r in got.collect()) == sorted(map(tuple, M.accuracy_rows(answers, queries, "m", "p").collect()))


def test_experiments_train_on_all_windows(spark):
    """Round 3, F6, F7, F10, F11, F12, F14, F15: more than 200,000 distinct windows, none of them left out of the training."""
    from seqsig.plans import experiments as X

    lines = spark.createDataFrame([(i, x.tolist()) for i, x in enumerate(np.random.default_rng(2).integers(0, 99, (600, 400)))], "piece_id long, line array<int>")
    index = X.indexed(lines, 2, iters=0)
    assert index.book.weights.sum() == 600 * 393 == index.postings.agg(F.sum("n")).first()[0]
    index.postings.unpersist()
    index.stats.unpersist()


def test_kernels_take_some_lines_at_a_time():
    """Round 3, F1: slices of a batch by beats; empty, missing and very long lines."""
    import pyarrow as pa

    from seqsig.operators.segment import line_slices

    rows = [[1] * 5, [], None, [2] * 30, [3] * 4, [4] * 4, None]
    batch = pa.RecordBatch.from_pydict({"line": pa.array(rows, pa.list_(pa.int32()))})
    some = [b.column("line").to_pylist() for b in line_slices([batch.slice(0, 0), batch, batch.slice(2, 3)], 10)]
    assert some == [rows[:3], [rows[3]], rows[4:], [None], [rows[3]], [rows[4]]]
    assert [b.num_rows for b in line_slices([batch], 1000)] == [7]


def test_every_method_at_every_size(spark, sf, monkeypatch):
    """Round 3, F13: the warp scan answers with more than 1,000 walks too."""
    from seqsig.plans import experiments as X

    asked = []
    monkeypatch.setattr(X, "methods_of", lambda lines, index, queries, methods, param: asked.append((param, tuple(methods), lines.count())) or [])
    X.scalability(spark, sf, (0, 1001), d=2, iters=0)
    pieces = asked[0][2]
    assert asked == [("added=0", ("signature", "grams", "warp"), pieces), ("added=1001", ("signature", "grams", "warp"), pieces + 1001)]


def test_keys_of_windows():
    """Round 3, F1: a byte a value where all of them fit, and back; every window has one key."""
    from seqsig.operators.segment import window_bytes, windows_of

    segs = np.array([[0, -128, 127], [128, 0, 0], [-129, 5, 5], [97, 98, 99], [1 << 30, -(1 << 30), 0]], np.int32)
    for own in (segs, segs[:1], segs[1:3], segs[:0]):
        keys = window_bytes(own).combine_chunks()
        back, at = windows_of(keys, 3)
        assert (back == own[at]).all() and sorted(at) == list(range(len(own)))
    assert [len(k) for k in window_bytes(segs).to_pylist()] == [3, 12, 12, 3, 12]
    assert windows_of(window_bytes(segs).combine_chunks().slice(1, 3), 3)[0].tolist() == [[97, 98, 99], [128, 0, 0], [-129, 5, 5]]


def test_small_lines_have_the_same_index(spark):
    """Round 3, F1: letters kept as bytes give the dictionary, codebook and postings that integers give."""
    from seqsig.plans.index import build_index

    rows = [(1, [97, 98, 99, 99, 98, 97] * 4), (2, [122, 97, 98, 99, 120, 121] * 3), (3, []), (4, None)]
    wide = spark.createDataFrame(rows, "piece_id long, line array<int>")
    small = wide.select("piece_id", F.col("line").cast("array<tinyint>").alias("line"))
    dictionary = [sorted((tuple(r["seg"]), r["weight"]) for r in line_dictionary(x, 4).collect()) for x in (wide, small)]
    assert dictionary[0] == dictionary[1] == sorted((tuple(r["seg"]), r["weight"]) for r in segment_dictionary(slide_segments(wide, 4)).collect())
    a, b = (build_index(x, 4, size=3, iters=2) for x in (wide, small))
    assert (a.book.centres == b.book.centres).all() and sorted(a.postings.collect()) == sorted(b.postings.collect())


def test_hums_by_all_methods_and_turns(spark, sf):
    """Round 3, F9: grams try twelve keys too, and users' turns ask for their conversations."""
    from seqsig.operators.baselines import gram_search
    from seqsig.plans import experiments as X
    from seqsig.plans.workloads import turn_queries

    lines = spark.createDataFrame([(1, [1, 5, 2, 7, 3]), (2, [9, 9, 9, 8, 8])], "piece_id long, line array<int>")
    sung = spark.createDataFrame([(-3, [4, 8, 5, 10, 6]), (5, [7, 7, 6, 6])], "query_id long, line array<int>")
    assert gram_search(lines, sung, 3, 1).count() == 0
    assert sorted(tuple(r) for r in gram_search(lines, sung, 3, 1, transpose="keys").collect()) == [(-3, 1, 1, 3), (5, 1, 2, 2)]
    told = spark.createDataFrame([(7, 0, "user", "Hello, my world"), (7, 1, "assistant", "a b c d e f g h i"), (8, 0, "user", None), (9, 0, "user", "short"), (9, 2, "user", "another turn")], "conv_id long, turn long, role string, text string")
    assert {(r["truth_id"], "".join(chr(97 + x) for x in r["line"])) for r in turn_queries(told, 4).collect()} == {(7, "hellomyworld"), (9, "anotherturn")}
    assert turn_queries(told.where("conv_id = 8"), 4).count() == 0
    rows = {(r["method"], r["param"], r["k"]): (r["n_queries"], r["hits"]) for r in X.hummed_queries(spark, sf, 16, 0, 10, methods=("signature", "grams")).collect()}
    assert rows["grams", "turns", 20][0] == 10 and rows["grams", "turns", 20][1] >= 9 and rows["signature", "turns", 20][0] == 10
    assert len(rows) == 6 * 2 * 4


def test_medoids_of_all_members(spark, sf, monkeypatch):
    """Round 3, F8: the medoid is the best of all members, not of the 64 heaviest; ties by weight, then by segment."""
    from seqsig.plans import experiments as X

    rng = np.random.default_rng(8)
    heavy, rest = [(9, [40, 0, 40, i]) for i in range(64)], [(int(w), x.tolist()) for w, x in zip(rng.integers(1, 4, 900), rng.integers(0, 12, (900, 4)))]
    rows = [(w, list(s)) for s, w in {tuple(x): w for w, x in rest + heavy}.items()]
    df = spark.createDataFrame(rows, "weight long, seg array<int>")
    segs, weight = np.array([x for _, x in rows], np.int32), np.array([w for w, _ in rows])
    for distance in ("warp", "manhattan", matrix_of("warp")):
        for centres in ([[40, 0, 40, 3]], [[0, 0, 0, 0], [9, 9, 9, 9], [99, 99, 99, 99], [40, 0, 40, 3]]):
            book = cluster.Codebook(np.array(centres, np.int32), np.zeros(len(centres), np.int64), 4, distance)
            got = cluster._updated(cluster.with_assignment(df, book), book, "medoid", None)
            cid = nearest(segs, book.centres, distance)[0]
            for c in range(len(centres)):
                own = np.flatnonzero(cid == c)
                if not len(own):
                    assert got[c].tolist() == centres[c]
                    continue
                sums = (matrix_of(distance)(segs[own], segs[own]) * weight[own][:, None]).sum(0)
                assert got[c].tolist() == segs[own[min(range(len(own)), key=lambda i: (sums[i], -weight[own[i]], segs[own[i]].tolist()))]].tolist()
    caps = []
    monkeypatch.setattr(X, "train_codebook", lambda segments, *args, **options: caps.append(options["cap"]) or cluster.train_codebook(segments, 2, iters=0, weighted=True))
    X.distance_ablation(spark, sf, 2, 0, (1,))
    assert caps == [None] * 5
