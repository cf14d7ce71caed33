"""The experiment workloads: each returns accuracy rows for its sweep, with the seconds that the answers to all queries took.

Rows of method `generation` hold the seconds that codebook and signatures took. Codebooks are trained with few rounds by
default; `iters` raises them. All lines, queries and scores are integers, and every choice is seeded, so a rerun gives
the same rows but for the seconds.
"""

from __future__ import annotations

import time
from functools import reduce

from pyspark.sql import DataFrame, SparkSession, functions as F

from ..operators.baselines import exact_substring, gram_search, warp_scan
from ..operators.cluster import train_codebook
from ..operators.collision import false_cover_grid, false_cover_mc_grid
from ..operators.search import Index, encode_queries, filter_search, search, search_keys
from ..operators.segment import line_dictionary, slide_segments, spread
from ..operators.signature import piece_stats
from ..sources.collections import collection
from ..sources.tables import table
from .index import build_index, delete_pieces, insert_frozen, merged
from .metrics import measured
from .workloads import PROFILES, excerpt_queries, hummed, passage_queries, perturb, turn_queries

UNION = lambda frames: reduce(DataFrame.unionByName, frames)


def dealt(df: DataFrame, key: str = "piece_id") -> DataFrame:
    """Kept, one task a core: a query or a line takes long over few bytes, and each of many tasks costs more than its rows."""
    return spread(df, key).persist()


def posed(queries: DataFrame) -> DataFrame:
    return dealt(queries, "query_id")


def c1(spark: SparkSession, sf_dir: str) -> DataFrame:
    return dealt(collection(spark, sf_dir, "c1"))


def indexed(lines: DataFrame, d: int, width: int = 8, step: int = 1, iters: int = 1, **train) -> Index:
    index = build_index(lines, width, step, size=d, iters=iters, **train)
    index.postings, index.stats = index.postings.persist(), index.stats.persist()
    return index


def training(make, param: str) -> tuple[Index, DataFrame]:
    """An index and its row of generation time: codebook and signatures, to the end."""
    began = time.perf_counter()
    index = make()
    index.postings.count()
    row = [("generation", param, 0, 0, 0, time.perf_counter() - began)]
    return index, index.postings.sparkSession.createDataFrame(row, "method string, param string, k int, n_queries long, hits long, seconds double")


def window_size(spark, sf_dir, widths=(4, 8, 16, 32), d=64, iters=1):
    lines, out = c1(spark, sf_dir), []
    queries = posed(excerpt_queries(lines, least=32 if min(widths) >= 32 else 8))
    for w in widths:
        index, made = training(lambda: indexed(lines, d, w, iters=iters), f"W={w}")
        out += [made, measured(lambda: search(index, queries, 20), queries, "signature", f"W={w}")]
    return UNION(out)


def step_size(spark, sf_dir, steps=(1, 2, 3, 4), d=64, iters=1, merges=("best", "union")):
    lines, out = c1(spark, sf_dir), []
    queries = posed(excerpt_queries(lines))
    for s in steps:
        index, made = training(lambda: indexed(lines, d, step=s, iters=iters), f"s={s}")
        out += [made, *(measured(lambda: search(index, queries, 20, merge=m), queries, f"signature {m}", f"s={s}") for m in merges)]
    return UNION(out)


def dimensionality(spark, sf_dir, ds=(16, 32, 64, 128), iters=1):
    lines, out = c1(spark, sf_dir), []
    queries = posed(excerpt_queries(lines))
    for d in ds:
        index, made = training(lambda: indexed(lines, d, iters=iters), f"D={d}")
        out += [made, measured(lambda: search(index, queries, 20), queries, "signature", f"D={d}")]
    return UNION(out)


def methods_of(lines: DataFrame, index: Index, queries: DataFrame, methods, param: str, keys: bool = False) -> list[DataFrame]:
    """Measured rows of each method on the same queries; keys: queries may be in any key."""
    run = {
        "signature": lambda: search_keys(index, queries, 20) if keys else search(index, queries, 20),
        "grams": lambda: gram_search(lines, queries, 3, 20, transpose="keys" if keys else "none"),
        "warp": lambda: warp_scan(lines, queries, 20, transpose="keys" if keys else "none"),
    }
    return [measured(run[m], queries, m, param) for m in methods]


def query_length(spark, sf_dir, fractions=(1 / 16, 1 / 8, 1 / 4, 1 / 2), d=64, iters=1, name="c1", methods=("signature", "grams", "warp")):
    lines = dealt(collection(spark, sf_dir, name))
    index, out = indexed(lines, d, iters=iters), []
    for f in fractions:
        out += methods_of(lines, index, posed(excerpt_queries(lines, fraction=f)), methods, f"L=1/{round(1 / f)}")
    return UNION(out)


def hummed_queries(spark, sf_dir, d=64, iters=1, per_profile=100, methods=("signature", "grams", "warp")):
    """Five singers, three of them in another key: every method tries all twelve keys. Then users' turns, asked of whole conversations as they are."""
    lines = c1(spark, sf_dir)
    index, out = indexed(lines, d, iters=iters), []
    for p in range(len(PROFILES)):
        queries = posed(hummed(excerpt_queries(lines, per_profile, beats=40, salt=p + 1), p))
        out += methods_of(lines, index, queries, methods, f"profile={p}", keys=True)
    talks = dealt(collection(spark, sf_dir, "c7"))
    asked = posed(turn_queries(table(spark, sf_dir, "conversations"), per_profile))
    return UNION([*out, *methods_of(talks, indexed(talks, d, iters=iters), asked, methods, "turns")])


def noise(spark, sf_dir, rates=(0.0, 0.05, 0.10, 0.15, 0.20), d=64, iters=1, name="c1", methods=("signature", "grams", "warp")):
    lines = dealt(collection(spark, sf_dir, name))
    index, exact, out = indexed(lines, d, iters=iters), excerpt_queries(lines), []
    for r in rates:
        out += methods_of(lines, index, posed(perturb(exact, r)), methods, f"noise={r:.2f}")
    return UNION(out)


def scalability(spark, sf_dir, added=(0, 500, 1000, 2000), d=64, iters=1, methods=("signature", "grams", "warp")):
    """Unrelated random walks are added to the pieces that queries ask for; every method answers at every size."""
    lines = c1(spark, sf_dir)
    queries, out = posed(excerpt_queries(lines)), []
    for n in added:
        every = lines if n == 0 else dealt(lines.unionByName(collection(spark, sf_dir, "c6", n=n)))
        index, made = training(lambda: indexed(every, d, iters=iters), f"added={n}")
        out += [made, *methods_of(every, index, queries, methods, f"added={n}")]
    return UNION(out)


def _parts(lines: DataFrame, rounds: int):
    """Base of 4/5 of the pieces and `rounds` later parts, by hash of the id."""
    h = F.pmod(F.xxhash64("piece_id"), F.lit(5 * rounds))
    return lines.where(h >= rounds), [lines.where(h == i) for i in range(rounds)]


def insertion(spark, sf_dir, rounds=5, d=64, iters=1, rebuild=True, baselines=()):
    """Frozen centres against a codebook trained anew after every batch."""
    lines = c1(spark, sf_dir)
    base, more = _parts(lines, rounds)
    index, out, now = indexed(base, d, iters=iters), [], base
    for i, part in enumerate(more):
        index, now = merged(index, insert_frozen(index, part)), now.unionByName(part)
        queries, param = posed(excerpt_queries(now)), f"inserted={i + 1}"
        out.append(measured(lambda: search(index, queries, 20), queries, "frozen", param))
        if rebuild:
            again, made = training(lambda: indexed(now, d, iters=iters), param)
            out += [made, measured(lambda: search(again, queries, 20), queries, "rebuild", param)]
        out += methods_of(now, index, queries, baselines, param)
    return UNION(out)


def deletion(spark, sf_dir, rounds=5, d=64, iters=1):
    lines = c1(spark, sf_dir)
    base, parts = _parts(lines, rounds)
    index, out, now = indexed(lines, d, iters=iters), [], lines
    for i, part in enumerate(parts):
        index, now = delete_pieces(index, part), now.join(part.select("piece_id"), "piece_id", "left_anti")
        queries = posed(excerpt_queries(now))
        out.append(measured(lambda: search(index, queries, 20), queries, "frozen", f"deleted={i + 1}"))
    return UNION(out)


def polyphony(spark, sf_dir, d=64, iters=1, methods=("signature", "grams", "warp")):
    """Highest voices of polyphonic pieces, asked for by a singer in another key."""
    lines = dealt(collection(spark, sf_dir, "c2"))
    index = indexed(lines, d, iters=iters)
    queries = posed(hummed(excerpt_queries(lines, beats=60), 1))
    return UNION(methods_of(lines, index, queries, methods, "hummed", keys=True))


def passages(spark, sf_dir, d=64, iters=1, k=20):
    """Benchmark passages in documents: a hit is any document that holds the passage verbatim."""
    lines = dealt(collection(spark, sf_dir, "c4").select("piece_id", F.col("line").cast("array<tinyint>").alias("line")))  # letters fit a byte: a quarter to keep and to send
    queries = posed(passage_queries(spark.read.parquet(f"{sf_dir}/benchmark.parquet")).where(F.size("line") >= 8))
    truth = exact_substring(lines, queries).persist()
    found = search(indexed(lines, d, iters=iters), queries, k).join(truth, ["query_id", "piece_id"]).groupBy("query_id").agg(F.min("rank").alias("rank"))
    n = truth.select("query_id").distinct().agg(F.count(F.lit(1)).alias("n_queries"))
    ks = (1, 5, 10, k)
    wide = found.agg(*(F.count(F.when(F.col("rank") <= x, 1)).alias(f"hits{i}") for i, x in enumerate(ks))).crossJoin(n)  # one search for all k
    rows = wide.selectExpr("n_queries", f"stack({len(ks)}, {', '.join(f'{x}, hits{i}' for i, x in enumerate(ks))}) AS (k, hits)")
    return rows.select(F.lit("signature").alias("method"), F.lit("passages").alias("param"), "k", "n_queries", "hits")


def score_ablation(spark, sf_dir, d=64, iters=1, rate=0.1):
    lines = c1(spark, sf_dir)
    index, queries = indexed(lines, d, iters=iters), posed(perturb(excerpt_queries(lines), rate))
    out = [measured(lambda: search(index, queries, 20, p), queries, "signature", p) for p in ("max_dim", "dominating", "infinite", "shortfall", "query", "zero")]
    return UNION([*out, measured(lambda: search(index, queries, 20, mismatch=False), queries, "signature", "no_mismatch")])


def slack_ablation(spark, sf_dir, d=64, iters=1, rate=0.1, slacks=((0, 0, 1), (1, 0, 1), (0, 2, 1), (0, 0, 2), (1, 2, 2))):
    """(eps, max_violations, probes, n_queries, hits, kept): queries whose piece passes the unranked filter, and pieces that pass in all."""
    lines = c1(spark, sf_dir)
    index, queries = indexed(lines, d, iters=iters), posed(perturb(excerpt_queries(lines), rate))
    truth, out = F.broadcast(queries.select("query_id", "truth_id")), []
    for eps, violations, probes in slacks:
        kept = filter_search(index, queries, eps, violations, probes).select("query_id", "piece_id").distinct().join(truth, "query_id")
        found = kept.agg(F.sum((F.col("piece_id") == F.col("truth_id")).cast("long")).alias("hits"), F.count(F.lit(1)).alias("kept"))
        out.append(found.select(F.lit(eps).alias("eps"), F.lit(violations).alias("max_violations"), F.lit(probes).alias("probes"), F.lit(queries.count()).alias("n_queries"), F.coalesce("hits", F.lit(0)).alias("hits"), "kept"))
    return UNION(out)


def distance_ablation(spark, sf_dir, d=64, iters=2, salts=(1, 2), name="c1", choices=(("warp", "medoid"), ("warp", "mean"), ("warp", "median"), ("warp", "barycenter"), ("euclid", "mean"))):
    lines, out = dealt(collection(spark, sf_dir, name)), []
    segments = line_dictionary(lines).persist()
    sets = [posed(excerpt_queries(lines, fraction=1 / 16, salt=s)) for s in salts]
    for distance, update in choices:
        book = train_codebook(segments, d, distance, update, iters=iters, cap=None, weighted=True)
        index = build_index(lines, book=book)
        index.postings = index.postings.persist()
        out += [measured(lambda: search(index, q, 20), q, f"{distance} {update}", f"salt={s}") for s, q in zip(salts, sets)]
    return UNION(out)


def over(experiment, spark, sf_dir, names, **options):
    """The experiment on several collections."""
    return UNION([experiment(spark, sf_dir, name=n, **options).withColumn("collection", F.lit(n)) for n in names])


def empirical_covers(spark, sf_dir, ds, ys, iters=1, n=1000, count=100, width=8):
    """(d, x, y, p): how often a random walk's signature covers that of an excerpt of y windows of another. Excerpts of all lengths are asked at once."""
    lines, out = dealt(collection(spark, sf_dir, "c6", n=n)), []
    segments = line_dictionary(lines, width).persist()
    sets = [excerpt_queries(lines, count, beats=y + width - 1).withColumn("query_id", F.col("query_id") + i * count) for i, y in enumerate(ys)]
    queries = posed(UNION(sets)).withColumn("y", F.get(F.array(*map(F.lit, ys)), F.floor(F.col("query_id") / count).cast("int")))
    stats = piece_stats(lines, width)
    pairs = queries.crossJoin(stats.select("piece_id", "n_segments")).where("piece_id <> truth_id").groupBy("y").agg(F.count(F.lit(1)).alias("pairs"), F.avg("n_segments").cast("int").alias("x")).persist()
    truth = F.broadcast(queries.select("query_id", "truth_id", "y"))
    for d in ds:
        index = build_index(lines, width, book=train_codebook(segments, d, iters=iters, sample_rows=200_000, weighted=True))
        asked = encode_queries(queries, index).select("query_id", "cid", "q").persist()
        dims = asked.groupBy("query_id").agg(F.count(F.lit(1)).alias("dims"))
        met = index.postings.join(F.broadcast(asked), "cid").where("n >= q").groupBy("query_id", "piece_id").agg(F.count(F.lit(1)).alias("met"))
        covers = met.join(F.broadcast(dims), "query_id").where("met = dims").join(truth, "query_id").where("piece_id <> truth_id").groupBy("y").agg(F.count(F.lit(1)).alias("covers"))
        p = F.coalesce("covers", F.lit(0)) / F.col("pairs")
        out.append(pairs.join(F.broadcast(covers), "y", "left").select(F.lit(d).alias("d"), "x", "y", p.alias("p")))
    return UNION(out)


def false_covers(spark, sf_dir, ds=(100, 200, 300, 400, 500), ys=(5, 10, 20, 43), x=393, trials=20_000, iters=1, n=1000):
    """(method, d, x, y, p): the model, its simulation and the walks."""
    drawn = false_cover_mc_grid(spark, x, list(ys), list(ds), trials).select("d", "x", "y", (F.col("covers") / F.col("trials")).alias("p"))
    parts = {"model": false_cover_grid(spark, list(ds), list(ys), x), "simulated": drawn, "walks": empirical_covers(spark, sf_dir, ds, ys, iters, n)}
    return UNION([df.select(F.lit(m).alias("method"), "d", "x", "y", "p") for m, df in parts.items()])


def identity_limit(spark, sf_dir):
    """No clustering: every distinct segment its own dimension."""
    lines = c1(spark, sf_dir)
    book = train_codebook(slide_segments(lines), init="identity")
    queries = posed(excerpt_queries(lines, fraction=1 / 16))
    return measured(lambda: search(build_index(lines, book=book), queries, 20), queries, "identity", "L=1/16")
