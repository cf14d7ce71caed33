"""More registered queries with SQL: whole-row comparisons where the older ones compare counts, and searches over steps and probes."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, functions as F

from ..functions import pitchline as P
from ..operators import baselines, collision
from ..operators import search as S
from ..operators.cluster import train_codebook
from ..operators.segment import slide_segments
from ..operators.signature import encode_lines
from ..sources.tables import NAMES, table
from . import experiments as X, metrics, sqltext as Q
from .index import StoredIndex, build_index
from .queries import FULL, LIST, ORACLE, QUERIES, asked, book, c1, index, longs, piece_sizes, query, shared

COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment", "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_type", "orders": "o_orderkey o_custkey o_orderdate", "lineitem": "l_orderkey l_linenumber l_suppkey l_quantity l_shipdate",
    "events": "event_id user_id ts value", "documents": "doc_id text lang source n_chars", "embeddings": "vec_id", "pages": "page_id url html", "benchmark": "item_id text",
    "labels": "doc_id quality toxic", "conversations": "conv_id turn role text",
}


def _profile(spark, sf_dir, name: str) -> DataFrame:
    """Rows, and of each column the values that are not null and the different ones."""
    cols = COLUMNS[name].split()
    return table(spark, sf_dir, name).agg(F.count(F.lit(1)).alias("n_rows"), *(F.count(c).alias(f"n_{c}") for c in cols), *(F.count_distinct(c).alias(f"d_{c}") for c in cols))


for _name in NAMES:
    QUERIES[f"profile_{_name}"] = lambda spark, sf_dir, n=_name: _profile(spark, sf_dir, n)
    ORACLE[f"profile_{_name}"] = f"SELECT count(*) AS n_rows, {', '.join(f'count({c}) AS n_{c}' for c in COLUMNS[_name].split())}, {', '.join(f'count(DISTINCT {c}) AS d_{c}' for c in COLUMNS[_name].split())} FROM {_name}"


# --- whole rows where older queries compare counts


@query(f"WITH {Q.C1} SELECT piece_id, {LIST.format('line')} FROM c1l")
def runs_expanded(spark, sf_dir):
    return longs(c1(spark, sf_dir).select("piece_id", P.expand_runs(P.runs_of(F.col("line"))).alias("line")))


_RUNS = f"WITH {Q.C1}, b AS (SELECT piece_id, unnest(line) AS p, generate_subscripts(line, 1) AS i FROM c1l), r AS (SELECT *, CASE WHEN p IS DISTINCT FROM lag(p) OVER (PARTITION BY piece_id ORDER BY i) THEN 1 ELSE 0 END AS new FROM b), g AS (SELECT *, sum(new) OVER (PARTITION BY piece_id ORDER BY i) AS g FROM r), z AS (SELECT piece_id, g, count(*) AS dur FROM g GROUP BY piece_id, g)"


@query(f"{_RUNS} SELECT piece_id, count(*) AS notes, sum(greatest(1, CAST(floor(dur * 1.2::DOUBLE + 0.5) AS BIGINT)))::BIGINT AS beats FROM z GROUP BY 1")
def tempo_rescaled_beats(spark, sf_dir):
    runs = P.rescale_tempo(P.runs_of(F.col("line")), 1.2)
    return longs(c1(spark, sf_dir).select("piece_id", F.size(runs).alias("notes"), F.size(P.expand_runs(runs)).alias("beats")))


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 3)}) SELECT piece_id FROM c1l WHERE piece_id NOT IN (SELECT piece_id FROM s WHERE seg = [9, 9, 9])")
def anti_gram(spark, sf_dir):
    lines = c1(spark, sf_dir)
    have = slide_segments(lines, 3).where(F.col("seg") == F.array(F.lit(9), F.lit(9), F.lit(9))).select("piece_id")
    return lines.select("piece_id").join(have, "piece_id", "left_anti")


@query("SELECT p_partkey AS piece_id, p_name, p_type FROM part WHERE lower(coalesce(p_name, '')) LIKE '%ring%' OR lower(coalesce(p_type, '')) LIKE '%ring%'")
def metadata_keyword_found(spark, sf_dir):
    return S.metadata_search(table(spark, sf_dir, "part"), "p_partkey", ["p_name", "p_type"], "ring")


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def rebuild_signatures(spark, sf_dir):
    """A rebuild over all pieces, without rounds, has the signatures of a fresh index."""
    store = StoredIndex(spark, shared(spark, "store"))
    store.publish(build_index(c1(spark, sf_dir).where("piece_id % 5 <> 0"), book=book(spark, sf_dir)))
    store.rebuild(c1(spark, sf_dir), size=16, iters=0)
    return longs(store.load().postings.select("piece_id", "cid", "n"))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}), k AS (SELECT seg, row_number() OVER (ORDER BY seg) - 1 AS cid FROM (SELECT DISTINCT seg FROM s)) SELECT piece_id, cid, count(*) AS n FROM s JOIN k USING (seg) GROUP BY 1, 2")
def identity_stored(spark, sf_dir):
    """Every distinct segment its own dimension, through a stored index and back."""
    store = StoredIndex(spark, shared(spark, "store"))
    store.publish(build_index(c1(spark, sf_dir), book=train_codebook(slide_segments(c1(spark, sf_dir)), init="identity")))
    again = store.load()
    return longs(encode_lines(c1(spark, sf_dir), again.book))


@query(f"WITH a AS ({Q.answers(16, k=20)}), t AS (WITH {Q.C1},{Q.excerpts()} SELECT query_id, truth_id FROM qs), r AS (SELECT query_id, min(rank) AS rank FROM a JOIN t USING (query_id) WHERE piece_id = truth_id GROUP BY 1) SELECT CAST(round(1000000 * (SELECT coalesce(sum(1.0::DOUBLE / rank), 0) FROM r) / (SELECT count(*) FROM t)) AS BIGINT) AS mrr_millionths")
def mean_reciprocal_rank_rounded(spark, sf_dir):
    q = asked(spark, sf_dir).persist()
    return metrics.mean_reciprocal_rank(S.search(index(spark, sf_dir), q, 20), q).select(F.round(F.col("mrr") * 1_000_000).cast("long").alias("mrr_millionths"))


# --- searches over steps, probes, stored parts


def _stepped(step: int) -> str:
    """scored() of an index with windows at every step-th beat and as many query versions."""
    sql = Q.scored(16, versions=step)
    sql = sql.replace("FROM c1s JOIN asg USING (seg) GROUP BY 1, 2),\nstat AS (SELECT piece_id, greatest(0, len(line) - 7) AS n_segments", f"FROM (SELECT * FROM c1s WHERE off % {step} = 0) JOIN asg USING (seg) GROUP BY 1, 2),\nstat AS (SELECT piece_id, CASE WHEN len(line) < 8 THEN 0 ELSE (len(line) - 8) // {step} + 1 END AS n_segments")
    return sql.replace("unnest(range(0, len(line) - 7)) AS i FROM vs", f"unnest(range(0, len(line) - 7, {step})) AS i FROM vs")


def _step_index(spark, sf_dir, step: int) -> S.Index:
    return build_index(c1(spark, sf_dir), step=step, book=book(spark, sf_dir))


for _s in (2, 3, 4):
    QUERIES[f"search_step{_s}_best"] = lambda spark, sf_dir, s=_s: longs(S.search(_step_index(spark, sf_dir, s), asked(spark, sf_dir)))
    ORACLE[f"search_step{_s}_best"] = f"WITH {_stepped(_s)} SELECT {Q.ANSWER} FROM ({Q.top('SELECT query_id, piece_id, max(score) AS score FROM sc GROUP BY 1, 2')})"
    QUERIES[f"search_step{_s}_union"] = lambda spark, sf_dir, s=_s: longs(S.search(_step_index(spark, sf_dir, s), asked(spark, sf_dir), merge="union"))
    _best = f"SELECT query_id, piece_id, max(score) AS score FROM ({Q.top('SELECT * FROM sc', keys='query_id, version')}) GROUP BY 1, 2"
    ORACLE[f"search_step{_s}_union"] = f"WITH {_stepped(_s)} SELECT {Q.ANSWER} FROM ({Q.top(_best, 1 << 30)})"

_NEAR = f"cp AS (SELECT a.seg AS a_, b.seg AS b_, a.cid * 100 + b.cid AS both_ FROM cb a CROSS JOIN cb b), {Q.warp('cp', 'cw', 8, 'a_', 'b_', 'both_')}, nr AS (SELECT both_ // 100 AS of_, both_ % 100 AS cid FROM (SELECT *, row_number() OVER (PARTITION BY both_ // 100 ORDER BY both_ // 100 = both_ % 100 DESC, d, both_ % 100) AS r FROM cw) WHERE r <= 3)"


@query(f"WITH {Q.scored(16)}, {_NEAR}, g AS (SELECT query_id, of_, piece_id, sum(n) AS n, any_value(q) AS q FROM (SELECT query_id, qp.cid AS of_, q, nr.cid AS cid FROM qp JOIN nr ON nr.of_ = qp.cid) JOIN post USING (cid) GROUP BY 1, 2, 3), h AS (SELECT query_id, piece_id, count(*) AS met FROM g WHERE n >= q GROUP BY 1, 2) SELECT query_id, piece_id FROM h JOIN qt USING (query_id) WHERE met = dims")
def filter_probes(spark, sf_dir):
    return S.filter_search(index(spark, sf_dir), asked(spark, sf_dir), probes=3).select("query_id", "piece_id")


@query(Q.answers(16))
def search_stored_parts(spark, sf_dir):
    """A search over a stored index of two parts, of which it reads its own buckets."""
    store, lines = StoredIndex(spark, shared(spark, "store")), c1(spark, sf_dir)
    store.publish(build_index(lines.where("piece_id % 5 <> 0"), book=book(spark, sf_dir)))
    store.insert_frozen(lines.where("piece_id % 5 = 0"))
    return longs(S.search(store.load(), asked(spark, sf_dir)))


# --- the warp scan: a query of eight beats against every beat of a piece, one state a beat


def _scan_sql(width: int = 8) -> str:
    x = lambda i: f"abs(q[{i}] - x)"
    cell = [x(1)]
    for i in range(2, width + 1):
        cell.append(f"{x(i)} + least(s[{i}], s[{i - 1}], {cell[-1]})")
    state = ", ".join([*cell, f"least(s[{width + 1}], {cell[-1]})"])
    start = ", ".join(["1000000"] * (width + 1))
    # the last eight cells and the best so far, carried from beat to beat
    return f"""WITH RECURSIVE {Q.C1},{Q.excerpts(part='0')},
        z AS (SELECT query_id, piece_id, 0 AS j, qs.line AS q, c1l.line AS l, [{start}]::INT[] AS s FROM qs CROSS JOIN c1l
            UNION ALL SELECT query_id, piece_id, j + 1, q, l, [{state}]::INT[] FROM (SELECT *, l[j + 1] AS x FROM z WHERE j < len(l))),
        v AS (SELECT query_id, piece_id, s[{width + 1}] AS score FROM z WHERE j = len(l) AND j > 0)
        SELECT {Q.ANSWER} FROM ({Q.top('SELECT * FROM v', order='score')})"""


@query(_scan_sql())
def warp_scan_eight_beats(spark, sf_dir):
    return longs(baselines.warp_scan(c1(spark, sf_dir), asked(spark, sf_dir, beats=8)))


@query(_scan_sql())
def warp_scan_eight_beats_prefiltered(spark, sf_dir):
    return longs(baselines.warp_scan(c1(spark, sf_dir), asked(spark, sf_dir, beats=8), prefilter=True))


# --- variants without SQL


@query()
def codebook_random(spark, sf_dir):
    return longs(train_codebook(slide_segments(c1(spark, sf_dir)), 32, init="random", iters=2).frame(spark).select("cid", F.transform("centre", lambda x: x.cast("int")).alias("seg"), "weight"))


@query()
def codebook_sampled(spark, sf_dir):
    """Trained on a hash sample of the distinct segments; all segments are assigned."""
    b = train_codebook(slide_segments(c1(spark, sf_dir)), 32, iters=2, sample_rows=500)
    return longs(encode_lines(c1(spark, sf_dir), b))


@query()
def search_manhattan(spark, sf_dir):
    b = train_codebook(slide_segments(c1(spark, sf_dir)), 32, "manhattan", "median", iters=2)
    return longs(S.search(build_index(c1(spark, sf_dir), book=b), asked(spark, sf_dir)))


@query()
def search_any_key(spark, sf_dir):
    return longs(S.search_keys(index(spark, sf_dir), asked(spark, sf_dir)))


@query()
def false_cover_independent(spark, sf_dir):
    """The approximation beside the exact value, for the event lines' sizes."""
    got = collision.false_cover_of(piece_sizes(spark, sf_dir), [100, 200, 300, 400, 500], [3, 9, 10, 20, 43])
    return got.select("d", "x", "y", "independent", F.col("p").alias("exact"), "pieces")


@query()
def expected_false_hits(spark, sf_dir):
    n = c1(spark, sf_dir).count()
    return spark.createDataFrame([(y, collision.expected_false_hits(n, 393, y, 400)) for y in (3, 9, 10, 20, 43)], "y int, hits double")


@query()
def ablation_slack(spark, sf_dir):
    return X.slack_ablation(spark, sf_dir, **FULL)


@query()
def speed_up_by_length(spark, sf_dir):
    """Accuracy and seconds of signature and grams against the warp scan's."""
    return metrics.compare_methods(X.query_length(spark, sf_dir, **FULL))


# --- sources, sinks, sketches


@query("SELECT doc_id, regexp_replace(coalesce(text, ''), '[\\n\\r]', ' ', 'g') AS line FROM documents")
def src_text_lines(spark, sf_dir):
    """Documents written and read as text files, a line each."""
    at = shared(spark, "text")
    flat = F.regexp_replace(F.coalesce("text", F.lit("")), "[\n\r]", " ")
    table(spark, sf_dir, "documents").select(F.concat_ws("\t", F.col("doc_id").cast("string"), flat)).write.text(at)
    parts = F.split("value", "\t", 2)
    return spark.read.text(at).select(parts[0].cast("long").alias("doc_id"), parts[1].alias("line"))


@query(f"WITH {Q.postings()} SELECT piece_id, sum(n)::BIGINT AS total, max(n_segments)::BIGINT AS n_segments FROM post JOIN stat USING (piece_id) GROUP BY 1")
def sink_bucketed_join(spark, sf_dir):
    """Postings and statistics as tables bucketed by piece: the join reads them without a shuffle."""
    i, names = index(spark, sf_dir), [f"seqsig_{x}_{uuid.uuid4().hex}" for x in ("postings", "stats")]
    for df, name in zip((i.postings, i.stats), names):
        df.write.bucketBy(8, "piece_id").sortBy("piece_id").saveAsTable(name)
    post, stats = (spark.table(name) for name in names)
    return longs(post.join(stats, "piece_id").groupBy("piece_id").agg(F.sum("n").alias("total"), F.max("n_segments").alias("n_segments")))


@query()
def approx_gram_counts(spark, sf_dir):
    """(gram, exact, estimate) of the 20 most frequent grams: a count-min sketch of all grams, never below the truth."""
    text = F.array_join(F.transform("seg", lambda x: x.cast("string")), " ")
    grams = slide_segments(c1(spark, sf_dir), 3).select(text.alias("gram")).persist()
    raw = grams.agg(F.count_min_sketch("gram", F.lit(0.0005), F.lit(0.99), F.lit(7)).alias("s")).first()["s"]
    sketch = spark.sparkContext._jvm.org.apache.spark.util.sketch.CountMinSketch.readFrom(raw)
    top = grams.groupBy("gram").agg(F.count(F.lit(1)).alias("exact")).orderBy(F.desc("exact"), "gram").limit(20).collect()
    return spark.createDataFrame([(r["gram"], r["exact"], sketch.estimateCount(r["gram"])) for r in top], "gram string, exact long, estimate long")
