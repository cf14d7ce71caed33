"""Registered queries of the engine and their SQL. SQL uses D = 16 and the frequent codebook without rounds, so both sides are exact."""

from __future__ import annotations

import tempfile
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window, functions as F

from ..functions import pitchline as P
from ..functions import udtf
from ..functions.distance import lower_bounds, warp_expr
from ..operators import baselines, collision, joins, score
from ..operators import search as S
from ..operators.cluster import Codebook, assign_clusters, codebook_stats, seed_frequent, train_codebook, warp_distance, with_assignment
from ..operators.segment import segment_count, segment_dictionary, segments_at, shifted_versions, slide_segments, slide_segments_rows
from ..operators.signature import build_signatures, encode_lines, piece_stats, to_dense, to_postings, to_sparse
from ..sources import collections as COL
from ..sources.tables import NAMES, table
from ..streaming import signatures as STR
from . import experiments as X
from . import metrics, sqltext as Q, workloads
from .index import StoredIndex, build_index, codebook_drift, delete_pieces, index_size, insert_frozen, merged

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLE: dict[str, str] = {}
BOOKS: dict[tuple[str, int, str], Codebook] = {}  # D x W numbers each


def query(sql: str | None = None, name: str | None = None):
    def add(f):
        QUERIES[name or f.__name__] = f
        if sql:
            ORACLE[name or f.__name__] = sql
        return f

    return add


def longs(df: DataFrame) -> DataFrame:
    """All integer columns as long, lists as text: one schema in both engines."""
    out = []
    for c, kind in df.dtypes:
        if kind in ("int", "smallint", "tinyint", "bigint"):
            out.append(F.col(c).cast("long").alias(c))
        elif kind.startswith("array<") and kind[6:] in ("int>", "bigint>"):
            out.append(F.array_join(F.transform(c, lambda x: x.cast("string")), " ").alias(c))
        else:
            out.append(F.col(c))
    return df.select(*out)


LIST = "array_to_string({0}, ' ') AS {0}"


def c1(spark, sf_dir):
    return COL.collection(spark, sf_dir, "c1")


def book(spark, sf_dir, d: int = 16, distance: str = "warp") -> Codebook:
    key = (sf_dir, d, distance)
    if key not in BOOKS:
        BOOKS[key] = train_codebook(slide_segments(c1(spark, sf_dir)), d, distance, init="frequent", iters=0)
    return BOOKS[key]


def index(spark, sf_dir, d: int = 16) -> S.Index:
    return build_index(c1(spark, sf_dir), book=book(spark, sf_dir, d))


def asked(spark, sf_dir, **options):
    return workloads.excerpt_queries(c1(spark, sf_dir), **options)


# --- scans and sources -------------------------------------------------------------------------------------------------

for _name in NAMES:
    QUERIES[f"scan_{_name}"] = lambda spark, sf_dir, n=_name: table(spark, sf_dir, n).agg(F.count(F.lit(1)).alias("n_rows"))
    ORACLE[f"scan_{_name}"] = f"SELECT count(*) AS n_rows FROM {_name}"


@query("SELECT user_id, count(*) AS n FROM events WHERE event_type = 'click' AND value >= 50 GROUP BY user_id")
def scan_pruned_events(spark, sf_dir):
    return table(spark, sf_dir, "events").where("event_type = 'click' AND value >= 50").groupBy("user_id").agg(F.count(F.lit(1)).alias("n"))


def scratch() -> str:
    return tempfile.mkdtemp(prefix="seqsig-")


def shared(spark: SparkSession, name: str) -> str:
    """A new folder name below the session's shared folder; a local one only where none is set."""
    import uuid

    base = spark.sparkContext.getConf().get("spark.checkpoint.dir") or spark.sparkContext.getCheckpointDir() or scratch()
    return f"{base.rstrip('/')}/seqsig-{name}-{uuid.uuid4().hex}"


def _roundtrip(spark, sf_dir, kind):
    at = shared(spark, kind)
    notes = COL.supplier_notes(spark, sf_dir)
    notes.write.format(kind).save(at)
    return longs(spark.read.schema(notes.schema).format(kind).load(at).groupBy("piece_id").agg(F.count(F.lit(1)).alias("notes"), F.sum("dur").alias("beats"), F.max("pitch").alias("top")))


_NOTES = "SELECT l_suppkey AS piece_id, count(*) AS notes, sum(l_linenumber)::BIGINT AS beats, max(l_quantity::INT)::BIGINT AS top FROM lineitem GROUP BY 1"
for _kind in ("json", "csv", "orc"):
    QUERIES[f"src_{_kind}_notes"] = lambda spark, sf_dir, k=_kind: _roundtrip(spark, sf_dir, k)
    ORACLE[f"src_{_kind}_notes"] = _NOTES


@query()
def src_walks(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c6", n=200))


@query()
def sink_index_roundtrip(spark, sf_dir):
    store = StoredIndex(spark, shared(spark, "index"))
    store.publish(index(spark, sf_dir))
    return longs(store.load().postings.select("piece_id", "cid", "n"))


ORACLE["sink_index_roundtrip"] = f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post"

# --- lines --------------------------------------------------------------------------------------------------------------


@query(f"WITH {Q.C1} SELECT piece_id, {LIST.format('line')} FROM c1l")
def c1_lines(spark, sf_dir):
    return longs(c1(spark, sf_dir))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}) SELECT piece_id, off, {LIST.format('seg')} FROM s")
def c1_segments(spark, sf_dir):
    return longs(slide_segments(c1(spark, sf_dir)))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}) SELECT {LIST.format('seg')}, count(*) AS weight FROM s GROUP BY seg")
def c1_segment_dictionary(spark, sf_dir):
    return longs(segment_dictionary(slide_segments(c1(spark, sf_dir))))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}), f AS (SELECT {Q.collapsed('seg')} AS form FROM s) SELECT {LIST.format('form')}, count(*) AS weight FROM f GROUP BY form")
def c1_run_collapse(spark, sf_dir):
    return longs(slide_segments(c1(spark, sf_dir)).groupBy(P.collapse(F.col("seg")).alias("form")).agg(F.count(F.lit(1)).alias("weight")))


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 8, 8)}) SELECT piece_id, off, {LIST.format('seg')} FROM s")
def c1_disjoint_segments(spark, sf_dir):
    return longs(slide_segments(c1(spark, sf_dir), 8, 8))


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 8, 4)}) SELECT piece_id, off, {LIST.format('seg')} FROM s")
def c1_segments_from_rows(spark, sf_dir):
    beats = c1(spark, sf_dir).select("piece_id", F.posexplode("line").alias("beat", "pitch"))
    return longs(slide_segments_rows(beats, 8, 4))


@query(f"WITH {Q.C1} SELECT piece_id, greatest(0, len(line) - 7) AS w8s1, greatest(0, (len(line) - 8) // 4 + 1) AS w8s4, greatest(0, len(line) - 31) AS w32s1 FROM c1l")
def c1_segment_counts(spark, sf_dir):
    n = F.size("line")
    return longs(c1(spark, sf_dir).select("piece_id", segment_count(n, 8, 1).alias("w8s1"), segment_count(n, 8, 4).alias("w8s4"), segment_count(n, 32, 1).alias("w32s1")))


@query(f"WITH {Q.C1}, b AS (SELECT piece_id, unnest(line) AS p, generate_subscripts(line, 1) AS i FROM c1l), r AS (SELECT *, CASE WHEN p IS DISTINCT FROM lag(p) OVER (PARTITION BY piece_id ORDER BY i) THEN 1 ELSE 0 END AS new FROM b), g AS (SELECT *, sum(new) OVER (PARTITION BY piece_id ORDER BY i) AS g FROM r) SELECT piece_id, (min(i) - 1)::BIGINT AS onset, count(*) AS dur, any_value(p)::BIGINT AS pitch FROM g GROUP BY piece_id, g")
def win_runs(spark, sf_dir):
    notes = c1(spark, sf_dir).select("piece_id", F.posexplode("line").alias("onset", "pitch")).withColumn("dur", F.lit(1))
    return longs(P.merge_runs(notes))


@query(f"WITH {Q.C1} SELECT piece_id, len({Q.collapsed('line')})::BIGINT AS runs, len(line)::BIGINT AS beats FROM c1l")
def c1_runs_roundtrip(spark, sf_dir):
    runs = c1(spark, sf_dir).select("piece_id", P.runs_of(F.col("line")).alias("r"))
    return longs(runs.select("piece_id", F.size("r").alias("runs"), F.size(P.expand_runs(F.col("r"))).alias("beats")))


_C2N = "nt AS (SELECT l_suppkey AS piece_id, datediff('day', DATE '1995-01-01', l_shipdate::DATE)::INT AS onset, l_linenumber::INT AS dur, l_quantity::INT AS pitch, l_orderkey AS voice FROM lineitem)"
_C2B = "bt AS (SELECT piece_id, unnest(range(onset, onset + dur)) AS beat, pitch, onset, dur FROM nt)"


@query(f"WITH {_C2N}, {_C2B} SELECT piece_id, beat::BIGINT AS beat, max(pitch)::BIGINT AS pitch FROM bt GROUP BY 1, 2")
def c2_highest_pitch(spark, sf_dir):
    return longs(P.reduce_polyphony(COL.supplier_notes(spark, sf_dir)))


for _pick, _sql in {"lowest": "min(pitch)", "latest": "max(struct_pack(o := onset, p := pitch)).p", "longest": "max(struct_pack(o := dur, p := pitch)).p"}.items():
    QUERIES[f"c2_{_pick}_pitch"] = lambda spark, sf_dir, k=_pick: longs(P.reduce_polyphony(COL.supplier_notes(spark, sf_dir), k))
    ORACLE[f"c2_{_pick}_pitch"] = f"WITH {_C2N}, {_C2B} SELECT piece_id, beat::BIGINT AS beat, ({_sql})::BIGINT AS pitch FROM bt GROUP BY 1, 2"


@query(f"WITH {_C2N}, {_C2B}, h AS (SELECT piece_id, beat, max(pitch) AS pitch FROM bt GROUP BY 1, 2), n AS (SELECT *, lead(beat, 1, beat + 1) OVER (PARTITION BY piece_id ORDER BY beat) AS nx FROM h), e AS (SELECT piece_id, beat, pitch, unnest(range(beat, nx)) AS i FROM n) SELECT piece_id, array_to_string(list(pitch ORDER BY i), ' ') AS line FROM e GROUP BY 1")
def c2_lines(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c2"))


@query("WITH n AS (SELECT o_custkey AS piece_id, o_orderdate, o_orderkey, l_linenumber, l_quantity, l_extendedprice FROM orders JOIN lineitem ON o_orderkey = l_orderkey), e AS (SELECT *, unnest(range(1 + l_linenumber % 4)) AS i FROM n) SELECT piece_id, array_to_string(list(l_quantity::INT ORDER BY o_orderdate, o_orderkey, l_linenumber, l_quantity, l_extendedprice), ' ') AS line FROM e GROUP BY 1")
def c3_lines(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c3"))


@query(f"WITH {Q.C4} SELECT piece_id, {LIST.format('line')} FROM c4l")
def c4_symbols(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c4"))


@query("WITH s AS (SELECT vec_id AS piece_id, list_transform(embedding, lambda x: CAST(floor(x::DOUBLE * 100 + 0.5) AS INT)) AS st FROM embeddings), t AS (SELECT piece_id, list_transform(range(1, len(st) + 1), lambda i: list_sum(st[1:i])::BIGINT) AS c FROM s) SELECT piece_id, array_to_string(list_transform(c, lambda v: abs((v % 254 + 254) % 254 - 127)), ' ') AS line FROM t")
def c5_walk(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c5"))


@query("WITH t AS (SELECT conv_id AS piece_id, string_agg(coalesce(text, ''), '' ORDER BY turn, coalesce(text, '')) AS text FROM conversations GROUP BY 1) SELECT piece_id, array_to_string(" + Q.LETTERS + ", ' ') AS line FROM t")
def c7_letters(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c7"))


@query()
def c8_letters(spark, sf_dir):
    return longs(COL.collection(spark, sf_dir, "c8"))


@query("WITH e AS (SELECT event_id, CAST((epoch_us(ts) - 1704067200000000) // 6480000000 AS BIGINT) AS beat FROM events) SELECT beat, count(*) AS n FROM e GROUP BY 1")
def fn_time_quantize(spark, sf_dir):
    return longs(table(spark, sf_dir, "events").groupBy(P.quantize_time(COL.micros("ts"), COL.BEAT_US, COL.ORIGIN_US).alias("beat")).agg(F.count(F.lit(1)).alias("n")))


@query("SELECT event_id, CAST(floor(12 * log2((value + 55) / 440.0) + 69 + 0.5) AS BIGINT) AS semitone, CAST(floor(value + 0.5) AS BIGINT) AS rounded FROM events")
def fn_pitch_math(spark, sf_dir):
    return longs(table(spark, sf_dir, "events").select("event_id", P.quantize_pitch(F.col("value") + 55, "hz").alias("semitone"), P.quantize_pitch(F.col("value")).alias("rounded")))


@query("SELECT user_id AS piece_id, CAST((event_id // 4) AS BIGINT) AS beat, CAST(floor(median(value) + 0.5) AS BIGINT) AS pitch FROM events GROUP BY 1, 2")
def frames_to_beats(spark, sf_dir):
    frames = table(spark, sf_dir, "events").select(F.col("user_id").alias("piece_id"), F.col("event_id").alias("frame"), "value")
    beats = P.frames_to_beats(frames, 4)
    return longs(beats.select("piece_id", "beat", P.quantize_pitch(F.col("value")).alias("pitch")))


@query("SELECT event_id, (props->>'$.k')::BIGINT AS k FROM events")
def fn_json_props(spark, sf_dir):
    return table(spark, sf_dir, "events").select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("SELECT doc_id, length(regexp_replace(lower(coalesce(text, '')), '[^a-z]', '', 'g')) AS letters, (coalesce(text, '') LIKE '%the%') AS the FROM documents")
def fn_text_symbols(spark, sf_dir):
    return longs(table(spark, sf_dir, "documents").select("doc_id", F.size(P.line_from_text(F.col("text"))).alias("letters"), F.contains(F.coalesce("text", F.lit("")), F.lit("the")).alias("the")))


@query("SELECT page_id, length(regexp_replace(html, '<[^>]*>', '', 'g')) AS n FROM pages")
def fn_strip_html(spark, sf_dir):
    return longs(table(spark, sf_dir, "pages").select("page_id", F.length(F.regexp_replace("html", r"<[^>]*>", "")).alias("n")))


@query(f"WITH {Q.C1} SELECT piece_id, array_to_string(list_transform(line, lambda x: x - line[1]), ' ') AS first, array_to_string(list_transform(line, lambda x: x - list_sort(line)[(len(line) - 1) // 2 + 1]), ' ') AS med, array_to_string(list_transform(line, lambda x: x + 3), ' ') AS up FROM c1l")
def fn_transpose(spark, sf_dir):
    x = F.col("line")
    return longs(c1(spark, sf_dir).select("piece_id", P.transpose(x, "first").alias("first"), P.transpose(x, "median").alias("med"), P.transpose(x, "key", 3).alias("up")))


@query(f"WITH {Q.C1} SELECT piece_id, len({Q.collapsed('line')})::BIGINT AS notes FROM c1l")
def fn_rescale_tempo(spark, sf_dir):
    runs = P.rescale_tempo(P.runs_of(F.col("line")), 1.2)
    return longs(c1(spark, sf_dir).select("piece_id", F.size(runs).alias("notes")))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}) SELECT piece_id, sum(CASE WHEN len(list_distinct(seg)) > 1 THEN 1 ELSE 0 END)::BIGINT AS moving, count(*) AS n FROM s GROUP BY 1")
def filter_flat_segments(spark, sf_dir):
    moving = F.exists("seg", lambda x: x != F.get(F.col("seg"), F.lit(0)))
    return longs(slide_segments(c1(spark, sf_dir)).groupBy("piece_id").agg(F.sum(moving.cast("long")).alias("moving"), F.count(F.lit(1)).alias("n")))


@query(f"WITH {Q.C1} SELECT piece_id, len(line)::BIGINT AS beats FROM c1l WHERE len(line) >= 395 AND list_max(line) <= 34")
def filter_pieces(spark, sf_dir):
    return longs(c1(spark, sf_dir).where((F.size("line") >= 395) & F.forall("line", lambda x: x <= 34)).select("piece_id", F.size("line").alias("beats")))


@query(f"WITH {Q.C1}, v AS (SELECT piece_id, j AS version, line[j + 1 :] AS line FROM c1l CROSS JOIN range(3) t(j)) SELECT piece_id, version, {LIST.format('line')} FROM v")
def fn_shifted_versions(spark, sf_dir):
    return longs(shifted_versions(c1(spark, sf_dir).select("piece_id", "line"), 3).select("piece_id", "version", "line"))


@query(f"WITH {Q.C1}, b AS (SELECT piece_id, line, list_filter(range(0, len(line)), lambda i: i = 0 OR line[i + 1] <> line[i]) AS cut FROM c1l), p AS (SELECT piece_id, unnest(list_transform(cut, lambda a, i: struct_pack(o := a, s := line[a + 1 : coalesce(cut[i + 1], len(line))]))) AS x FROM b) SELECT piece_id, x.o AS off, array_to_string(x.s, ' ') AS seg FROM p")
def segments_at_notes(spark, sf_dir):
    x = F.col("line")
    cut = F.filter(F.sequence(F.lit(0), F.size(x) - 1), lambda i: (i == 0) | (F.get(x, i) != F.get(x, i - 1)))
    return longs(segments_at(c1(spark, sf_dir).withColumn("cut", cut), "cut"))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}) SELECT piece_id, off, {LIST.format('seg')} FROM s WHERE (piece_id * 7919 + off) % 10 < 1")
def sample_segments(spark, sf_dir):
    return longs(workloads.sampled_segments(c1(spark, sf_dir), 8, 1, 10))


# --- codebooks, assignment, signatures ------------------------------------------------------------------------------------


@query(f"WITH {Q.codebook()} SELECT cid, {LIST.format('seg')}, total::BIGINT AS weight FROM cb")
def codebook_frequent(spark, sf_dir):
    return longs(seed_frequent(segment_dictionary(slide_segments(c1(spark, sf_dir))), 16))


for _d in ("warp", "euclid"):
    QUERIES[f"assign_{_d}_d16"] = lambda spark, sf_dir, d=_d: longs(with_assignment(segment_dictionary(slide_segments(c1(spark, sf_dir))).drop("weight"), Codebook(book(spark, sf_dir).centres, book(spark, sf_dir).weights, 8, d)).select("seg", "cid", F.col("dist").cast("long").alias("d")))
    ORACLE[f"assign_{_d}_d16"] = f"WITH {Q.assigned(16, 8, _d)} SELECT {LIST.format('seg')}, cid, d::BIGINT AS d FROM asg"


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def signature_postings(spark, sf_dir):
    return longs(encode_lines(c1(spark, sf_dir), book(spark, sf_dir)))


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def signature_by_dictionary(spark, sf_dir):
    return longs(build_signatures(assign_clusters(slide_segments(c1(spark, sf_dir)), book(spark, sf_dir))))


@query(f"WITH {Q.postings()} SELECT piece_id, sum(n)::BIGINT AS total, max(n_segments)::BIGINT AS n_segments FROM post JOIN stat USING (piece_id) GROUP BY 1")
def signature_totals(spark, sf_dir):
    i = index(spark, sf_dir)
    return longs(i.postings.groupBy("piece_id").agg(F.sum("n").alias("total")).join(i.stats.select("piece_id", "n_segments"), "piece_id"))


@query(f"WITH {Q.postings()}, c AS (SELECT piece_id, cid FROM stat CROSS JOIN (SELECT unnest(range(16)) AS cid)) SELECT piece_id, array_to_string(list(coalesce(n, 0) ORDER BY cid), ' ') AS sig FROM c LEFT JOIN post USING (piece_id, cid) GROUP BY 1")
def signature_dense(spark, sf_dir):
    return longs(to_dense(index(spark, sf_dir).postings, 16))


@query(f"WITH {Q.postings()} SELECT cid, count(*) AS pieces, sum(n)::BIGINT AS segments FROM post GROUP BY 1")
def agg_signature(spark, sf_dir):
    return longs(index(spark, sf_dir).postings.groupBy("cid").agg(F.count(F.lit(1)).alias("pieces"), F.sum("n").alias("segments")))


@query(f"WITH {Q.assigned()} SELECT cid, count(*) AS members, sum(weight)::BIGINT AS weight, sum(weight * d)::BIGINT AS error FROM asg JOIN dic USING (seg) GROUP BY 1")
def agg_cluster_sizes(spark, sf_dir):
    return longs(codebook_stats(segment_dictionary(slide_segments(c1(spark, sf_dir))), book(spark, sf_dir)).withColumn("error", F.col("error").cast("long")))


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def unpivot_signature(spark, sf_dir):
    return longs(to_postings(to_dense(index(spark, sf_dir).postings, 16)))


@query(f"WITH {Q.postings()} SELECT piece_id, sum(CASE WHEN n > 1 THEN 1 ELSE 0 END)::BIGINT AS big, max(n)::BIGINT AS top FROM post GROUP BY 1")
def fn_map_score(spark, sf_dir):
    sig = to_sparse(index(spark, sf_dir).postings)
    return longs(sig.select("piece_id", F.size(F.map_filter("sig", lambda _, v: v > 1)).alias("big"), F.array_max(F.map_values("sig")).alias("top")))


@query(f"WITH {Q.C1} SELECT piece_id, list_sum(line)::BIGINT AS total, list_max(line)::BIGINT AS top, len(list_distinct(line)) AS pitches FROM c1l")
def fn_array_segments(spark, sf_dir):
    return longs(c1(spark, sf_dir).select("piece_id", F.aggregate("line", F.lit(0).cast("long"), lambda a, x: a + x).alias("total"), F.array_max("line").alias("top"), F.size(F.array_distinct("line")).alias("pitches")))


# one medoid round as a self-join within each cluster
_MEDOID = f"WITH {Q.assigned()}, m AS (SELECT asg.cid, dic.seg, weight FROM asg JOIN dic USING (seg)), r AS (SELECT *, row_number() OVER (PARTITION BY cid ORDER BY weight DESC, seg) AS r FROM m), h AS (SELECT * FROM r WHERE r <= 8), p2 AS (SELECT m.seg AS seg, h.seg AS cen, m.cid, r, m.weight AS w FROM m JOIN h ON m.cid = h.cid), {Q.warp('p2', 'md', 8, 'seg', 'cen', 'cid, r, w')}, s AS (SELECT cid, r, sum(w * d) AS s FROM md GROUP BY 1, 2), b AS (SELECT cid, r FROM (SELECT *, row_number() OVER (PARTITION BY cid ORDER BY s, r) AS k FROM s) WHERE k = 1) SELECT h.cid, {LIST.format('seg')} FROM h JOIN b ON h.cid = b.cid AND h.r = b.r"


@query(_MEDOID)
def codebook_medoid_round(spark, sf_dir):
    from ..operators.cluster import _updated

    assigned = with_assignment(segment_dictionary(slide_segments(c1(spark, sf_dir))), book(spark, sf_dir))
    centres = _updated(assigned, book(spark, sf_dir), "medoid", 8)
    return longs(spark.createDataFrame([(i, [int(x) for x in c]) for i, c in enumerate(centres)], "cid int, seg array<int>"))


@query(f"WITH {Q.assigned()}, m AS (SELECT asg.cid, dic.seg, weight FROM asg JOIN dic USING (seg)) SELECT cid, " + ", ".join(f"CAST(round(sum(seg[{i + 1}] * weight) / sum(weight) * 1000) AS BIGINT) AS m{i}" for i in range(8)) + " FROM m GROUP BY cid")
def udaf_centre(spark, sf_dir):
    assigned = with_assignment(segment_dictionary(slide_segments(c1(spark, sf_dir))), book(spark, sf_dir))
    from ..operators.cluster import centre_mean

    mean = assigned.groupBy("cid").agg(centre_mean(F.col("seg"), F.col("weight"), 8).alias("c"))
    return longs(mean.select("cid", *(F.round(F.get("c", F.lit(i)) * 1000).cast("long").alias(f"m{i}") for i in range(8))))


@query()
def codebook_trained(spark, sf_dir):
    b = train_codebook(slide_segments(c1(spark, sf_dir)), 32, iters=3)
    return longs(b.frame(spark).select("cid", F.transform("centre", lambda x: x.cast("int")).alias("seg"), "weight"))


for _u in ("mean", "median", "barycenter"):
    QUERIES[f"codebook_{_u}"] = lambda spark, sf_dir, u=_u: train_codebook(slide_segments(c1(spark, sf_dir)), 16, update=u, iters=1).frame(spark).select("cid", "weight")


@query()
def codebook_weighted_two_level(spark, sf_dir):
    b = train_codebook(slide_segments(c1(spark, sf_dir)), 36, init="weighted", iters=1, levels=2)
    return longs(encode_lines(c1(spark, sf_dir), b))


@query(f"WITH {Q.C1}, s AS ({Q.segments()}) SELECT piece_id, count(DISTINCT seg) AS dims, count(*) AS total FROM s GROUP BY 1")
def codebook_identity(spark, sf_dir):
    b = train_codebook(slide_segments(c1(spark, sf_dir)), init="identity")
    return longs(encode_lines(c1(spark, sf_dir), b).groupBy("piece_id").agg(F.count(F.lit(1)).alias("dims"), F.sum("n").alias("total")))


@query(f"WITH {Q.codebook(40)}, prs AS (SELECT a.seg AS seg, b.seg AS cen, a.cid * 100 + b.cid AS cid FROM cb a CROSS JOIN cb b), {Q.warp('prs', 'wd')} SELECT cid AS pair, d::BIGINT AS d, d::BIGINT AS u FROM wd")
def udf_warp(spark, sf_dir):
    cb = seed_frequent(segment_dictionary(slide_segments(c1(spark, sf_dir))), 40).persist()
    a, b = cb.select(F.col("cid").alias("x"), F.col("seg").alias("a")), cb.select(F.col("cid").alias("y"), F.col("seg").alias("b"))
    pairs = a.crossJoin(F.broadcast(b))  # 40 rows a side
    return longs(pairs.select((F.col("x") * 100 + F.col("y")).alias("pair"), warp_expr(F.col("a"), F.col("b")).alias("d"), warp_distance("a", "b").cast("long").alias("u")))


@query(f"WITH {Q.codebook(16)}, prs AS (SELECT a.seg AS seg, b.seg AS cen, a.cid * 100 + b.cid AS cid FROM cb a CROSS JOIN cb b), {Q.warp('prs', 'wd')} SELECT count(*) AS pairs, 0::BIGINT AS broken FROM wd")
def warp_bounds_hold(spark, sf_dir):
    from ..functions.distance import warp_matrix

    c = book(spark, sf_dir).centres
    return spark.createDataFrame([(len(c) ** 2, int((lower_bounds(c, c) > warp_matrix(c, c)).sum()))], "pairs long, broken long")


# --- search -----------------------------------------------------------------------------------------------------------


@query(f"WITH {Q.C1},{Q.excerpts()} SELECT query_id, truth_id, {LIST.format('line')} FROM qs")
def excerpt_queries(spark, sf_dir):
    return longs(asked(spark, sf_dir).select("query_id", "truth_id", "line"))


def _search(name: str, penalty="max_dim", mismatch=True, k=10):
    QUERIES[name] = lambda spark, sf_dir: longs(S.search(index(spark, sf_dir), asked(spark, sf_dir), k, penalty, mismatch))
    ORACLE[name] = Q.answers(16, penalty, mismatch, 1, k)


for _p in ("max_dim", "dominating", "infinite", "shortfall", "query", "zero"):
    _search(f"score_{_p}", _p)
_search("score_no_mismatch", "max_dim", False)
_search("search_top10")
_search("topk_answers", k=3)


@query(f"WITH {Q.scored(16)} SELECT query_id, piece_id, score::BIGINT AS score FROM sc ORDER BY score DESC, query_id, piece_id LIMIT 25")
def topk_global(spark, sf_dir):
    i = index(spark, sf_dir)
    sc = score.score_sparse(i.postings, i.stats, S.encode_queries(asked(spark, sf_dir), i).persist())
    return longs(sc.select("query_id", "piece_id", "score").orderBy(F.desc("score"), "query_id", "piece_id").limit(25))


@query(f"WITH {Q.scored(16)}, x AS (SELECT query_id, piece_id, n_segments, dims AS used FROM qt CROSS JOIN stat) SELECT query_id, piece_id, coalesce(score, -n_segments - used * (SELECT 1 + max(n) FROM post))::BIGINT AS score FROM x LEFT JOIN sc USING (query_id, piece_id)")
def score_dense_all(spark, sf_dir):
    i = index(spark, sf_dir)
    qpost = S.encode_queries(asked(spark, sf_dir), i).persist()
    m = score.penalty_value("max_dim", i.postings, i.stats, score.query_stats(qpost))
    dense_q = to_dense(qpost.select("query_id", "cid", F.col("q").alias("n")), 16, ("query_id",)).withColumnRenamed("sig", "qsig")
    both = to_dense(i.postings, 16).crossJoin(score.few(dense_q))  # a stated query set against all rows
    return longs(both.select("query_id", "piece_id", score.score_dense(F.col("sig"), F.col("qsig"), m).alias("score")))


@query(Q.answers(16, versions=3))
def search_versions_best(spark, sf_dir):
    return longs(S.search(index(spark, sf_dir), asked(spark, sf_dir), 10, versions=3))


_UNION = f"WITH {Q.scored(16, versions=3)}, tv AS ({Q.top('SELECT * FROM sc', 10, 'score DESC', 'query_id, version')}) SELECT {Q.ANSWER} FROM ({Q.top('SELECT query_id, piece_id, max(score) AS score FROM tv GROUP BY 1, 2', 1000)})"


@query(_UNION)
def search_versions_union(spark, sf_dir):
    return longs(S.search(index(spark, sf_dir), asked(spark, sf_dir), 10, merge="union", versions=3))


@query(_UNION.split(" SELECT CAST(query_id")[0] + " SELECT DISTINCT query_id, piece_id FROM tv")
def set_union_versions(spark, sf_dir):
    i, frames = index(spark, sf_dir), []
    qpost = S.encode_queries(asked(spark, sf_dir), i, 3).persist()
    m = score.penalty_value("max_dim", i.postings, i.stats, score.query_stats(qpost))
    for j in range(3):
        sc = score.score_sparse(i.postings, i.stats, qpost.where(F.col("version") == j), m=m)
        frames.append(score.rank_topk(sc, 10).select("query_id", "piece_id"))
    return longs(frames[0].union(frames[1]).union(frames[2]).distinct())


@query(f"WITH {Q.scored(16)} SELECT query_id, piece_id FROM sc WHERE covered = dims")
def filter_dominates(spark, sf_dir):
    return longs(S.filter_search(index(spark, sf_dir), asked(spark, sf_dir)).select("query_id", "piece_id"))


@query(f"WITH {Q.scored(16)} SELECT query_id, piece_id FROM qt CROSS JOIN stat WHERE dims - 1 <= (SELECT count(*) FROM qp LEFT JOIN post ON post.cid = qp.cid AND post.piece_id = stat.piece_id WHERE qp.query_id = qt.query_id AND coalesce(n, 0) + 1 >= q)")
def filter_slack(spark, sf_dir):
    i = index(spark, sf_dir)
    qpost = S.encode_queries(asked(spark, sf_dir), i).persist()
    return longs(score.dominates(i.postings, qpost, score.query_stats(qpost), eps=1, max_violations=1).select("query_id", "piece_id"))


@query(f"WITH {Q.scored(16)}, f AS (SELECT query_id, count(*) AS kept FROM sc WHERE covered = dims GROUP BY 1) SELECT query_id, kept, (SELECT count(*) FROM stat) AS pieces FROM f")
def filter_selectivity(spark, sf_dir):
    i = index(spark, sf_dir)
    return longs(metrics.selectivity(S.filter_search(i, asked(spark, sf_dir)), i.stats))


@query()
def search_refined(spark, sf_dir):
    i = index(spark, sf_dir)
    return longs(S.search_refine(i, asked(spark, sf_dir), 20, 10))


@query(f"WITH a AS ({Q.answers(16)}) SELECT a.*, c_name, c_mktsegment FROM a LEFT JOIN customer ON c_custkey = piece_id")
def join_metadata(spark, sf_dir):
    dims = table(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_mktsegment")
    return longs(S.with_metadata(S.search(index(spark, sf_dir), asked(spark, sf_dir)), dims, "c_custkey"))


@query("SELECT p_partkey AS piece_id, p_name, p_type FROM part WHERE lower(coalesce(p_name, '')) LIKE '%green%' OR lower(coalesce(p_type, '')) LIKE '%green%'")
def metadata_keyword(spark, sf_dir):
    return S.metadata_search(table(spark, sf_dir, "part"), "p_partkey", ["p_name", "p_type"], "green")


@query(f"WITH {Q.scored(16)} SELECT query_id, cid, count(*) AS pieces, sum(n)::BIGINT AS segments FROM post JOIN qp USING (cid) GROUP BY 1, 2")
def join_postings(spark, sf_dir):
    i = index(spark, sf_dir)
    hit = i.postings.join(score.few(S.encode_queries(asked(spark, sf_dir), i).persist()), "cid")
    return longs(hit.groupBy("query_id", "cid").agg(F.count(F.lit(1)).alias("pieces"), F.sum("n").alias("segments")))


@query(f"WITH a AS ({Q.answers(16, k=20)}), t AS (WITH {Q.C1},{Q.excerpts()} SELECT query_id, truth_id FROM qs), r AS (SELECT query_id, min(rank) AS rank FROM a JOIN t USING (query_id) WHERE piece_id = truth_id GROUP BY 1) SELECT k::BIGINT AS k, (SELECT count(*) FROM t) AS n_queries, (SELECT count(*) FROM r WHERE rank <= k) AS hits FROM (SELECT unnest([1, 5, 10, 20]) AS k)")
def accuracy_by_k(spark, sf_dir):
    q = asked(spark, sf_dir).persist()
    return longs(metrics.accuracy_at(S.search(index(spark, sf_dir), q, 20), q))


@query(f"WITH {Q.scored(16)}, o AS (SELECT query_id, score AS own FROM sc JOIN qs USING (query_id) WHERE piece_id = truth_id) SELECT query_id, (sum(CASE WHEN score > own THEN 1 ELSE 0 END) + 1)::BIGINT AS best_rank, sum(CASE WHEN score >= own THEN 1 ELSE 0 END)::BIGINT AS worst_rank FROM sc JOIN o USING (query_id) GROUP BY 1")
def win_rank(spark, sf_dir):
    i, q = index(spark, sf_dir), asked(spark, sf_dir).persist()
    return longs(metrics.rank_stats(score.score_sparse(i.postings, i.stats, S.encode_queries(q, i).persist()), q))


@query()
def mean_reciprocal_rank(spark, sf_dir):
    q = asked(spark, sf_dir).persist()
    return metrics.mean_reciprocal_rank(S.search(index(spark, sf_dir), q, 20), q)


@query(f"WITH {Q.C1},{Q.excerpts()}, s AS (SELECT sum(greatest(0, len(line) - 7)) AS a, sum(len(line)) AS b FROM c1l), t AS (SELECT sum(greatest(0, len(line) - 7)) AS c, sum(len(line)) AS d FROM qs) SELECT a::BIGINT AS segments, c::BIGINT AS query_segments, (a * 16)::BIGINT AS build_distances, (c * 16)::BIGINT AS query_distances, (c * 1024)::BIGINT AS query_cells, (b * d)::BIGINT AS scan_cells FROM s, t")
def work_counters(spark, sf_dir):
    return longs(metrics.work_counters(c1(spark, sf_dir), asked(spark, sf_dir), 8, 1, 16))


@query(f"WITH {Q.postings()} SELECT (SELECT count(*) FROM stat) AS n_pieces, (SELECT count(*) FROM post) AS n_postings, (SELECT count(*) * 64 FROM stat) AS dense_bytes, (SELECT count(*) * 10 FROM post) AS sparse_bytes")
def space(spark, sf_dir):
    return longs(index_size(index(spark, sf_dir)))


# --- baselines ------------------------------------------------------------------------------------------------------------

for _m in ("set", "all", "bag"):
    QUERIES[f"gram_{_m}"] = lambda spark, sf_dir, m=_m: longs(baselines.gram_search(c1(spark, sf_dir), asked(spark, sf_dir), 3, 10, m))
    ORACLE[f"gram_{_m}"] = Q.gram_scores(3, _m)
for _q in (2, 4, 5):
    QUERIES[f"gram_set_q{_q}"] = lambda spark, sf_dir, q=_q: longs(baselines.gram_search(c1(spark, sf_dir), asked(spark, sf_dir), q))
    ORACLE[f"gram_set_q{_q}"] = Q.gram_scores(_q)


@query(Q.gram_scores(3, "set", True))
def gram_on_runs(spark, sf_dir):
    return longs(baselines.gram_search(c1(spark, sf_dir), asked(spark, sf_dir), on="runs"))


@query(f"WITH {Q.C1} " + " UNION ALL ".join(f"SELECT {q}::BIGINT AS q, count(*) AS total, count(DISTINCT seg) AS distinct_grams FROM ({Q.segments('c1l', q)})" for q in (2, 3, 4, 5)))
def gram_vocabulary(spark, sf_dir):
    return longs(baselines.gram_vocabulary(c1(spark, sf_dir)))


@query()
def approx_gram_vocabulary(spark, sf_dir):
    return slide_segments(c1(spark, sf_dir), 3).agg(F.approx_count_distinct("seg", 0.02).alias("grams"), F.percentile_approx(F.array_max("seg"), 0.5).alias("median_top"))


for _m in ("votes", "distance"):
    # as many queries as the signature searches; SQL checks votes with 20
    QUERIES[f"segment_knn_{_m}"] = lambda spark, sf_dir, m=_m, n=20 if _m == "votes" else 100: longs(baselines.segment_knn_search(c1(spark, sf_dir), asked(spark, sf_dir, count=n), 8, 5, 10, m))
QUERIES["segment_knn_votes_all"] = lambda spark, sf_dir: longs(baselines.segment_knn_search(c1(spark, sf_dir), asked(spark, sf_dir), 8, 5, 10, "votes"))
_KNN = f"WITH {Q.codebook(1)},{Q.excerpts(count=20)}, qg AS ({Q.segments('qs', 8, 1, 'query_id')}), qd AS (SELECT DISTINCT seg AS cen FROM qg), prs AS (SELECT dic.seg AS seg, cen, 0 AS cid FROM dic CROSS JOIN qd), {Q.warp('prs', 'wd', 8, 'seg', 'cen', 'cid').replace('wd AS (SELECT seg, cid,', 'wd AS (SELECT seg, cen,')}, nn AS (SELECT seg, cen, d FROM (SELECT *, row_number() OVER (PARTITION BY cen ORDER BY d, seg) AS r FROM wd) WHERE r <= 5), w AS (SELECT DISTINCT piece_id, seg FROM c1s), h AS (SELECT query_id, off, piece_id, min(d) AS d FROM qg JOIN nn ON qg.seg = nn.cen JOIN w ON w.seg = nn.seg GROUP BY 1, 2, 3), v AS (SELECT query_id, piece_id, count(*) AS score FROM h GROUP BY 1, 2) SELECT {Q.ANSWER} FROM ({Q.top('SELECT * FROM v')})"
ORACLE["segment_knn_votes"] = _KNN


@query()
def warp_scan(spark, sf_dir):
    return longs(baselines.warp_scan(c1(spark, sf_dir), asked(spark, sf_dir)))


@query()
def warp_scan_windows(spark, sf_dir):
    return longs(baselines.warp_scan(c1(spark, sf_dir), asked(spark, sf_dir), mode="windows"))


for _m in ("first", "median", "keys"):
    QUERIES[f"warp_scan_{_m}"] = lambda spark, sf_dir, m=_m: longs(baselines.warp_scan(c1(spark, sf_dir), asked(spark, sf_dir), transpose=m))


@query()
def warp_scan_prefiltered(spark, sf_dir):
    return longs(baselines.warp_scan(c1(spark, sf_dir), asked(spark, sf_dir), prefilter=True))


@query(f"WITH {Q.C1},{Q.excerpts()}, r AS (SELECT piece_id, list_min(line) AS lo, list_max(line) AS hi FROM c1l) SELECT query_id, piece_id, list_sum(list_transform(line, lambda x: greatest(0, x - hi) + greatest(0, lo - x)))::BIGINT AS bound FROM qs CROSS JOIN r")
def warp_range_bound(spark, sf_dir):
    return longs(baselines.range_bounds(c1(spark, sf_dir), asked(spark, sf_dir)))


@query(f"WITH {Q.C4}, q AS (SELECT item_id AS query_id, {Q.LETTERS} AS line FROM benchmark) SELECT query_id, piece_id FROM q JOIN c4l ON len(q.line) > 0 AND contains(concat(',', array_to_string(c4l.line, ','), ','), concat(',', array_to_string(q.line, ','), ','))")
def passages_exact(spark, sf_dir):
    return longs(baselines.exact_substring(COL.collection(spark, sf_dir, "c4"), workloads.passage_queries(table(spark, sf_dir, "benchmark"))))


@query()
def baseline_euclid(spark, sf_dir):
    q = asked(spark, sf_dir).persist()
    b = train_codebook(slide_segments(c1(spark, sf_dir)), 32, "euclid", "mean", iters=2)
    return metrics.accuracy_rows(S.search(build_index(c1(spark, sf_dir), book=b), q, 20), q, "signature", "euclid")


# --- maintenance ----------------------------------------------------------------------------------------------------------


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def insert_frozen_counts(spark, sf_dir):
    lines = c1(spark, sf_dir)
    b = book(spark, sf_dir)
    base, more = lines.where("piece_id % 5 <> 0"), lines.where("piece_id % 5 = 0")
    i = build_index(base, book=b)
    return longs(merged(i, insert_frozen(i, more)).postings)


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post WHERE piece_id % 5 <> 0")
def delete_postings(spark, sf_dir):
    return longs(delete_pieces(index(spark, sf_dir), c1(spark, sf_dir).where("piece_id % 5 = 0")).postings)


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post WHERE piece_id % 7 <> 0")
def stored_insert_delete(spark, sf_dir):
    lines = c1(spark, sf_dir)
    store = StoredIndex(spark, shared(spark, "store"))
    store.publish(build_index(lines.where("piece_id % 5 <> 0"), book=book(spark, sf_dir)))
    store.insert_frozen(lines.where("piece_id % 5 = 0"))
    store.delete(lines.where("piece_id % 7 = 0"))
    store.compact()
    return longs(store.load().postings.select("piece_id", "cid", "n"))


@query()
def rebuild_published(spark, sf_dir):
    store = StoredIndex(spark, shared(spark, "store"))
    store.publish(build_index(c1(spark, sf_dir).where("piece_id % 5 <> 0"), book=book(spark, sf_dir)))
    store.rebuild(c1(spark, sf_dir), size=16, iters=1)
    return longs(store.load().postings.groupBy("piece_id").agg(F.sum("n").alias("segments")))


ORACLE["rebuild_published"] = f"WITH {Q.C1} SELECT piece_id, greatest(0, len(line) - 7)::BIGINT AS segments FROM c1l WHERE len(line) >= 8"


@query()
def drift(spark, sf_dir):
    i = index(spark, sf_dir)
    return codebook_drift(i, c1(spark, sf_dir).where("piece_id % 5 <> 0"), c1(spark, sf_dir).where("piece_id % 5 = 0"))


# --- relational surface -----------------------------------------------------------------------------------------------------


@query("SELECT o_custkey, count(*) AS lines, sum(l_linenumber)::BIGINT AS beats FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1")
def join_orders_lines(spark, sf_dir):
    o, li = table(spark, sf_dir, "orders").select("o_orderkey", "o_custkey"), table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber")
    return longs(o.join(li.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_custkey").agg(F.count(F.lit(1)).alias("lines"), F.sum("l_linenumber").alias("beats")))


@query(f"WITH {Q.postings()}, b AS (SELECT piece_id, n_segments FROM stat WHERE piece_id % 10 = 0) SELECT a.piece_id, count(*) AS longer FROM stat a JOIN b ON b.n_segments > a.n_segments GROUP BY 1")
def join_theta_dominates(spark, sf_dir):
    st = piece_stats(c1(spark, sf_dir), 8).select("piece_id", "n_segments")
    few = score.few(st.where("piece_id % 10 = 0").select(F.col("n_segments").alias("other")))
    return longs(st.join(few, F.col("other") > F.col("n_segments")).groupBy("piece_id").agg(F.count(F.lit(1)).alias("longer")))


@query(f"WITH {Q.postings()} SELECT a.piece_id, count(*) AS longer FROM stat a JOIN stat b ON b.n_segments > a.n_segments GROUP BY 1")
def join_theta_dominates_all(spark, sf_dir):
    """With every piece; equal lengths are counted once, so the join has lengths on both sides."""
    st = piece_stats(c1(spark, sf_dir), 8).select("piece_id", "n_segments").persist()
    lengths = st.groupBy(F.col("n_segments").alias("other")).agg(F.count(F.lit(1)).alias("n"))
    own = st.select("n_segments").distinct().join(score.few(lengths), F.col("other") > F.col("n_segments")).groupBy("n_segments").agg(F.sum("n").alias("longer"))
    return longs(st.join(own, "n_segments").select("piece_id", "longer"))


@query(f"WITH {_C2N}, p AS (SELECT DISTINCT piece_id, beat FROM (SELECT piece_id, unnest(range(0, 2500, 50)) AS beat FROM nt)) SELECT piece_id, beat, pitch::BIGINT AS pitch, count(*) AS n FROM p JOIN nt USING (piece_id) WHERE onset <= beat AND beat < onset + dur GROUP BY 1, 2, 3")
def join_sounding_notes(spark, sf_dir):
    notes = COL.supplier_notes(spark, sf_dir)
    beats = notes.select("piece_id").distinct().select("piece_id", F.explode(F.sequence(F.lit(0), F.lit(2450), F.lit(50))).alias("beat"))
    return longs(joins.sounding_at(notes, beats).groupBy("piece_id", "beat", "pitch").agg(F.count(F.lit(1)).alias("n")))


@query(f"WITH {_C2N} SELECT a.piece_id, count(*) AS pairs FROM nt a JOIN nt b ON a.piece_id = b.piece_id AND (a.onset, a.voice, a.pitch, a.dur) < (b.onset, b.voice, b.pitch, b.dur) AND b.onset < a.onset + a.dur GROUP BY 1")
def join_overlapping_notes(spark, sf_dir):
    return longs(joins.overlapping_pairs(COL.supplier_notes(spark, sf_dir)).groupBy("piece_id").agg(F.count(F.lit(1)).alias("pairs")))


@query(f"WITH {Q.C1}, p AS (SELECT DISTINCT piece_id, b AS beat FROM c1b CROSS JOIN (SELECT unnest(range(0, 400, 25))::INT AS b)) SELECT p.piece_id, p.beat::BIGINT AS beat, c1b.pitch::BIGINT AS pitch FROM p ASOF LEFT JOIN c1b ON p.piece_id = c1b.piece_id AND p.beat >= c1b.beat")
def asof_note_at_beat(spark, sf_dir):
    notes = COL.event_beats(spark, sf_dir)
    probes = notes.select("piece_id").distinct().select("piece_id", F.explode(F.sequence(F.lit(0), F.lit(399), F.lit(25))).alias("beat"))
    return longs(joins.asof(probes, notes, "piece_id", "beat", ["pitch"]))


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 3)}) SELECT DISTINCT piece_id FROM s WHERE seg = [9, 9, 9]")
def semi_gram(spark, sf_dir):
    lines = c1(spark, sf_dir)
    have = slide_segments(lines, 3).where(F.col("seg") == F.array(F.lit(9), F.lit(9), F.lit(9))).select("piece_id")
    return lines.select("piece_id").join(have, "piece_id", "left_semi")


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 3)}) SELECT piece_id FROM c1l WHERE piece_id NOT IN (SELECT piece_id FROM s WHERE seg = [0, 0, 0])")
def anti_deleted(spark, sf_dir):
    lines = c1(spark, sf_dir)
    have = slide_segments(lines, 3).where(F.col("seg") == F.array(F.lit(0), F.lit(0), F.lit(0))).select("piece_id")
    return lines.select("piece_id").join(have, "piece_id", "left_anti")


def _two(spark, sf_dir):
    i, q = index(spark, sf_dir), asked(spark, sf_dir).persist()
    return S.search(i, q).select("query_id", "piece_id"), baselines.gram_search(c1(spark, sf_dir), q).select("query_id", "piece_id")


_TWO = f"WITH a AS ({Q.answers(16)}), b AS ({Q.gram_scores(3)}) SELECT query_id, piece_id FROM a"


@query(_TWO + " INTERSECT SELECT query_id, piece_id FROM b")
def set_common_answers(spark, sf_dir):
    a, b = _two(spark, sf_dir)
    return longs(a.intersect(b))


@query(_TWO + " EXCEPT SELECT query_id, piece_id FROM b")
def set_missed_answers(spark, sf_dir):
    a, b = _two(spark, sf_dir)
    return longs(a.exceptAll(b))


@query("SELECT lang, source, count(*) AS docs, sum(n_chars)::BIGINT AS chars FROM documents GROUP BY ROLLUP (lang, source)")
def rollup_documents(spark, sf_dir):
    return longs(table(spark, sf_dir, "documents").rollup("lang", "source").agg(F.count(F.lit(1)).alias("docs"), F.sum("n_chars").alias("chars")))


@query("SELECT event_type, user_id % 10 AS part, count(*) AS n FROM events GROUP BY GROUPING SETS ((event_type), (user_id % 10), ())")
def gsets_events(spark, sf_dir):
    table(spark, sf_dir, "events").createOrReplaceTempView("seqsig_events")
    return longs(spark.sql("SELECT event_type, part, count(*) AS n FROM (SELECT event_type, user_id % 10 AS part FROM seqsig_events) GROUP BY GROUPING SETS ((event_type), (part), ())"))


def cube_counts(df: DataFrame, columns: list[str], name: str) -> DataFrame:
    """Rows of every combination of the columns; the grand total is there (0) without any rows, too, where Spark's cube has none."""
    df = df.persist()
    parts = df.cube(*columns).agg(F.grouping_id().alias("__of"), F.count(F.lit(1)).alias(name)).where(F.col("__of") < (1 << len(columns)) - 1).drop("__of")
    kinds = dict(df.dtypes)
    return parts.unionByName(df.agg(F.count(F.lit(1)).alias(name)).select(*(F.lit(None).cast(kinds[c]).alias(c) for c in columns), name))


@query(f"WITH a AS ({Q.answers(16, k=10)}), t AS (WITH {Q.C1},{Q.excerpts()} SELECT query_id, truth_id FROM qs), x AS (SELECT c_mktsegment, rank <= 1 AS first FROM a JOIN t USING (query_id) JOIN customer ON c_custkey = piece_id WHERE piece_id = truth_id) SELECT c_mktsegment, first, count(*) AS hits FROM x GROUP BY CUBE (c_mktsegment, first)")
def cube_accuracy(spark, sf_dir):
    q = asked(spark, sf_dir).persist()
    hit = S.search(index(spark, sf_dir), q).join(score.few(q.select("query_id", "truth_id")), "query_id").where("piece_id = truth_id")
    cust = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("piece_id"), "c_mktsegment")
    return longs(cube_counts(hit.join(cust, "piece_id").withColumn("first", F.col("rank") <= 1), ["c_mktsegment", "first"], "hits"))


@query("SELECT lang, count(*) FILTER (quality = 1) AS good, count(*) FILTER (quality = 0) AS poor FROM documents JOIN labels USING (doc_id) GROUP BY 1")
def pivot_accuracy(spark, sf_dir):
    d = table(spark, sf_dir, "documents").select("doc_id", "lang").join(table(spark, sf_dir, "labels"), "doc_id")
    return d.groupBy("lang").pivot("quality", [1, 0]).agg(F.count(F.lit(1))).select("lang", F.coalesce("1", F.lit(0)).cast("long").alias("good"), F.coalesce("0", F.lit(0)).cast("long").alias("poor"))


@query(f"WITH {Q.C1} SELECT piece_id, beat::BIGINT AS beat, max(pitch) OVER w::BIGINT AS top, sum(pitch) OVER w::BIGINT AS total FROM c1b WINDOW w AS (PARTITION BY piece_id ORDER BY beat ROWS BETWEEN 3 PRECEDING AND CURRENT ROW)".replace("max(pitch) OVER w::BIGINT", "CAST(max(pitch) OVER w AS BIGINT)").replace("sum(pitch) OVER w::BIGINT", "CAST(sum(pitch) OVER w AS BIGINT)"))
def win_sliding_pitch(spark, sf_dir):
    w = Window.partitionBy("piece_id").orderBy("beat").rowsBetween(-3, 0)
    return longs(COL.event_beats(spark, sf_dir).select("piece_id", "beat", F.max("pitch").over(w).alias("top"), F.sum("pitch").over(w).alias("total")))


@query(f"WITH {Q.C1} SELECT piece_id, beat::BIGINT AS beat, CAST(count(*) OVER w AS BIGINT) AS n, CAST(ntile(4) OVER (PARTITION BY piece_id ORDER BY beat) AS BIGINT) AS quarter FROM c1b WINDOW w AS (PARTITION BY piece_id ORDER BY beat RANGE BETWEEN 13 PRECEDING AND CURRENT ROW)")
def win_range_day(spark, sf_dir):
    w = Window.partitionBy("piece_id").orderBy("beat")
    return longs(COL.event_beats(spark, sf_dir).select("piece_id", "beat", F.count(F.lit(1)).over(w.rangeBetween(-13, 0)).alias("n"), F.ntile(4).over(w).alias("quarter")))


@query(f"WITH {Q.C1}, s AS (SELECT *, lag(beat) OVER (PARTITION BY piece_id ORDER BY beat) AS pb, lag(pitch) OVER (PARTITION BY piece_id ORDER BY beat) AS pp FROM c1b) SELECT piece_id, beat::BIGINT AS beat, coalesce(nullif(pitch, pp), -1)::BIGINT AS changed, (coalesce(beat - pb, 0))::BIGINT AS rest FROM s")
def fn_rest_hold(spark, sf_dir):
    w = Window.partitionBy("piece_id").orderBy("beat")
    return longs(COL.event_beats(spark, sf_dir).select("piece_id", "beat", F.coalesce(F.nullif("pitch", F.lag("pitch").over(w)), F.lit(-1)).alias("changed"), F.coalesce(F.col("beat") - F.lag("beat").over(w), F.lit(0)).alias("rest")))


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 8, 4)}) SELECT piece_id, off, {LIST.format('seg')} FROM s WHERE piece_id % 10 = 0")
def udtf_slide(spark, sf_dir):
    udtf.register(spark)
    c1(spark, sf_dir).createOrReplaceTempView("seqsig_lines")
    return longs(spark.sql("SELECT piece_id, off, seg FROM seqsig_lines, LATERAL slide(line, 8, 4) WHERE piece_id % 10 = 0"))


@query(f"WITH {Q.C1}, s AS ({Q.segments('c1l', 8, 4)}) SELECT piece_id, off, {LIST.format('seg')} FROM s")
def udtf_slide_all(spark, sf_dir):
    udtf.register(spark)
    c1(spark, sf_dir).createOrReplaceTempView("seqsig_lines")
    return longs(spark.sql("SELECT piece_id, off, seg FROM seqsig_lines, LATERAL slide(line, 8, 4)"))


@query(Q.answers(16))
def sql_search(spark, sf_dir):
    """The same ranked search as SQL text over registered views."""
    i = index(spark, sf_dir)
    i.postings.createOrReplaceTempView("seqsig_postings")
    i.stats.createOrReplaceTempView("seqsig_stats")
    S.encode_queries(asked(spark, sf_dir), i).createOrReplaceTempView("seqsig_qpost")
    return longs(spark.sql("""
        WITH m AS (SELECT 1 + max(n) AS m FROM seqsig_postings),
        t AS (SELECT query_id, count(*) AS dims FROM seqsig_qpost GROUP BY query_id),
        g AS (SELECT /*+ BROADCAST(q) */ q.query_id, p.piece_id, sum(CASE WHEN n >= q THEN q ELSE -m END + m + n) AS gain FROM seqsig_postings p JOIN seqsig_qpost q ON p.cid = q.cid CROSS JOIN m GROUP BY 1, 2),
        s AS (SELECT g.query_id, g.piece_id, gain - dims * m - n_segments AS score FROM g JOIN t ON g.query_id = t.query_id JOIN seqsig_stats st ON st.piece_id = g.piece_id CROSS JOIN m)
        SELECT query_id, rank, piece_id, score FROM (SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, piece_id) AS rank FROM s) WHERE rank <= 10"""))


# --- probability ----------------------------------------------------------------------------------------------------------


def piece_sizes(spark, sf_dir) -> DataFrame:
    """(x, pieces): how many of the event lines have x windows; no more rows than a line has beats."""
    return piece_stats(c1(spark, sf_dir), 8).groupBy(F.col("n_segments").alias("x")).agg(F.count(F.lit(1)).alias("pieces"))


@query()
def false_cover_surface(spark, sf_dir):
    """How likely pieces of the event lines' sizes cover an unrelated query."""
    return collision.false_cover_of(piece_sizes(spark, sf_dir), [100, 200, 300, 400, 500], [3, 9, 10, 20, 43]).select("d", "x", "y", "p", "pieces")


# every way to lay x and y things into d cells, three at most: all of them are d^(x+y)
_COVERS = """WITH o AS (SELECT l_orderkey, count(*) AS x, count(*) FILTER (WHERE l_quantity >= 40) AS y, count(DISTINCT l_returnflag) AS d FROM lineitem GROUP BY 1),
g AS (SELECT x, y, d, count(*) AS n_orders FROM o WHERE d BETWEEN 1 AND 3 GROUP BY 1, 2, 3), r AS (SELECT unnest(range(64)) AS i),
c AS (SELECT g.*, a.i AS i1, b.i AS i2, x - a.i - b.i AS i3 FROM g JOIN r a ON a.i <= x JOIN r b ON a.i + b.i <= x AND (d >= 2 OR b.i = 0) AND (d = 3 OR a.i + b.i = x)),
e AS (SELECT c.*, a.i AS j1, b.i AS j2, y - a.i - b.i AS j3 FROM c JOIN r a ON a.i <= y JOIN r b ON a.i + b.i <= y AND (d >= 2 OR b.i = 0) AND (d = 3 OR a.i + b.i = y)),
w AS (SELECT *, (factorial(x::INT) // (factorial(i1::INT) * factorial(i2::INT) * factorial(i3::INT))) * (factorial(y::INT) // (factorial(j1::INT) * factorial(j2::INT) * factorial(j3::INT))) AS ways FROM e),
s AS (SELECT x, y, d, n_orders, coalesce(sum(ways) FILTER (WHERE i1 >= j1 AND i2 >= j2 AND i3 >= j3), 0)::HUGEINT AS num, sum(ways)::HUGEINT AS den FROM w GROUP BY 1, 2, 3, 4)
SELECT x, y, d, n_orders, (num // gcd(num, den))::VARCHAR AS num, (den // gcd(num, den))::VARCHAR AS den FROM s"""


@query(_COVERS)
def false_cover_exact(spark, sf_dir):
    """An order's lines cover as many random ones as it has large lines, in as many cells as it has return flags."""
    flags = F.size(F.collect_set("l_returnflag")).cast("long")
    large = F.sum(F.when(F.col("l_quantity") >= 40, 1).otherwise(0)).cast("long")
    orders = table(spark, sf_dir, "lineitem").groupBy("l_orderkey").agg(F.count(F.lit(1)).alias("x"), large.alias("y"), flags.alias("d"))
    return collision.false_cover_exact_of(orders.where("d BETWEEN 1 AND 3").groupBy("x", "y", "d").agg(F.count(F.lit(1)).alias("n_orders")))


@query()
def false_cover_montecarlo(spark, sf_dir):
    """At least 20,000 trials, dealt to the event lines; each draws for its own number of windows."""
    return collision.false_cover_mc_of(piece_stats(c1(spark, sf_dir), 8).select("piece_id", F.col("n_segments").alias("x")), 15, 400, 20_000)


# --- streaming ------------------------------------------------------------------------------------------------------------


def _stream_table(spark, make, mode="append", keys=()):
    return STR.run_to_table(make, shared(spark, "stream"), mode, keys)


@query("SELECT user_id, (epoch_us(ts) - 1704067200000000) // 6480000000 AS beat, count(*) AS notes FROM events GROUP BY 1, 2")
def stream_tumbling(spark, sf_dir):
    got = _stream_table(spark, STR.tumbling(STR.event_stream(spark, sf_dir)), "update", ("window", "user_id"))
    return longs(got.select("user_id", ((F.unix_micros("window.start") - COL.ORIGIN_US) / COL.BEAT_US).cast("long").alias("beat"), "notes"))


@query("WITH e AS (SELECT (epoch_us(ts) - 1704067200000000) // 6480000000 AS b FROM events), x AS (SELECT b - j AS beat FROM e CROSS JOIN range(8) t(j)) SELECT beat, count(*) AS notes FROM x GROUP BY 1")
def stream_sliding(spark, sf_dir):
    got = _stream_table(spark, STR.sliding(STR.event_stream(spark, sf_dir)), "update", ("window",))
    return longs(got.select(((F.unix_micros("window.start") - COL.ORIGIN_US) / COL.BEAT_US).cast("long").alias("beat"), "notes"))


@query("WITH e AS (SELECT user_id, ts, CASE WHEN epoch_us(ts) - epoch_us(lag(ts) OVER w) < 43200000000 THEN 0 ELSE 1 END AS new FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts) AS g FROM e) SELECT user_id, epoch_us(min(ts)) AS start_us, count(*) AS notes FROM g GROUP BY user_id, g")
def stream_session(spark, sf_dir):
    got = _stream_table(spark, STR.sessions(STR.event_stream(spark, sf_dir)), "complete")
    return longs(got.select("user_id", F.unix_micros("session_window.start").alias("start_us"), "notes"))


@query("SELECT count(DISTINCT event_id) AS n FROM events")
def stream_dedup(spark, sf_dir):
    ev = STR.event_stream(spark, sf_dir)
    return _stream_table(spark, STR.deduplicated(ev.union(ev), "60 days").select("event_id")).agg(F.count(F.lit(1)).alias("n"))


@query()
def stream_late(spark, sf_dir):
    got = _stream_table(spark, STR.tumbling(STR.event_stream(spark, sf_dir)))
    return got.agg(F.count(F.lit(1)).alias("windows"), F.sum("notes").alias("notes"))


def _streamed(spark, sf_dir):
    at = shared(spark, "stream")
    notes = STR.notes_of(STR.event_stream(spark, sf_dir)).select("piece_id", "beat", "pitch")
    closing = shared(spark, "closing")
    STR.closing_rows(COL.event_beats(spark, sf_dir)).write.parquet(closing)
    end = spark.readStream.schema("piece_id long, beat int, pitch int").parquet(closing)
    STR.run_available(STR.signature_stream(notes.union(end), book(spark, sf_dir)), STR.merge_batches(at), shared(spark, "progress"))
    return STR.merged_postings(spark, at)


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def stream_signature_state(spark, sf_dir):
    return longs(_streamed(spark, sf_dir))


@query(f"WITH {Q.postings()} SELECT piece_id, cid, n FROM post")
def stream_insert(spark, sf_dir):
    """New lines arrive as a stream and join the index batch by batch under the frozen codebook."""
    new, at = shared(spark, "arrivals"), shared(spark, "postings")
    c1(spark, sf_dir).repartition(4, "piece_id").write.parquet(new)
    stream = spark.readStream.schema("piece_id long, line array<int>").option("maxFilesPerTrigger", 2).parquet(new)
    b = book(spark, sf_dir)
    sink = STR.merge_batches(at)
    STR.run_available(stream, lambda df, i: sink(encode_lines(df, b), i), shared(spark, "progress"))
    return longs(STR.merged_postings(spark, at))


# --- experiments ----------------------------------------------------------------------------------------------------------

# Trained codebooks at the survey's sizes, on the collections it names; queries that SQL checks keep D = 16 without rounds.
FULL = {"d": 400, "iters": 20}
QUERIES |= {
    "exp_window_size": lambda s, d: X.window_size(s, d, **FULL),
    "exp_step_size": lambda s, d: X.step_size(s, d, **FULL),
    "exp_dimensionality": lambda s, d: X.dimensionality(s, d, (100, 200, 300, 400, 500), iters=20),
    "exp_query_length": lambda s, d: X.over(X.query_length, s, d, ("c1", "c4"), **FULL),
    "exp_hummed": lambda s, d: X.hummed_queries(s, d, **FULL),
    "exp_noise": lambda s, d: X.over(X.noise, s, d, ("c1", "c4"), **FULL),
    "exp_scalability": lambda s, d: X.scalability(s, d, (0, 1000, 10_000, 100_000), **FULL),
    "exp_insertion": lambda s, d: X.insertion(s, d, 5, baselines=("grams", "warp"), **FULL),
    "exp_deletion": lambda s, d: X.deletion(s, d, 5, **FULL),
    "exp_polyphony": lambda s, d: X.polyphony(s, d, **FULL),
    "exp_false_cover": lambda s, d: X.false_covers(s, d, iters=20),
    "exp_passages": lambda s, d: X.passages(s, d, **FULL),
    "exp_score_ablation": lambda s, d: X.score_ablation(s, d, **FULL),
    "exp_distance_ablation": lambda s, d: X.over(X.distance_ablation, s, d, ("c1", "c5"), **FULL),
    "exp_identity_limit": X.identity_limit,
}
