"""Registered queries of the training-data operators, with production parameters over whole tables."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, functions as F

from . import byte_bpe, compaction, context_mixing, decontaminate, exact_dedup, language_id, line_templates, near_join, repeated_windows, site_tree


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def remainder(mod: int):
    return F.crc32(F.col("doc_id").cast("string")) % mod


def op3_exact_dedup(spark, sf_dir):
    return exact_dedup.exact_groups(table(spark, sf_dir, "documents"))


def op5_byte_bpe(spark, sf_dir):
    return byte_bpe.encode_column(table(spark, sf_dir, "documents"), *byte_bpe.public_vocabulary(), keep=["doc_id"], with_ids=False)


def op8_language_id(spark, sf_dir):
    docs = table(spark, sf_dir, "documents")
    model = language_id.train(docs, skip_remainder=2)
    return language_id.identify(docs, model, keep=["doc_id"]).select("doc_id", (remainder(4) == 2).alias("held_out"), "lang_pred", "score")


def op1_decontaminate(spark, sf_dir):
    return decontaminate.find_leaks(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op2_context_mixing(spark, sf_dir):
    return context_mixing.lm_scores(table(spark, sf_dir, "documents"), remainder(5) == 1)


def op4_repeated_windows(spark, sf_dir):
    return repeated_windows.repeat_digests(table(spark, sf_dir, "documents"), width=200)


def op6_line_templates(spark, sf_dir):
    return line_templates.template_digests(table(spark, sf_dir, "documents"))


def op7_site_tree(spark, sf_dir):
    return site_tree.extract(table(spark, sf_dir, "pages"))


def op9_ngram_jaccard(spark, sf_dir):
    return near_join.near_components(table(spark, sf_dir, "documents"), width=4, percent=85)


def op10_compaction(spark, sf_dir):
    return compaction.compacted(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (op1_decontaminate, op2_context_mixing, op3_exact_dedup, op4_repeated_windows, op5_byte_bpe, op6_line_templates, op7_site_tree, op8_language_id, op9_ngram_jaccard, op10_compaction)}

WHITE = r"'[\x20\x09-\x0D]+'"
ORACLE = {
    "op4_repeated_windows": """
        WITH d AS (SELECT row_number() OVER () AS r, doc_id, hex(encode(coalesce(text, ''))) AS h FROM documents),
        w AS (SELECT r, unnest(range(0, length(h) // 2 - 199)) AS i, h FROM d WHERE length(h) >= 400),
        k AS (SELECT r, i, md5(substr(h, 2 * i + 1, 400)) AS m FROM w),
        t AS (SELECT r, i FROM k JOIN (SELECT m FROM k GROUP BY m HAVING count(*) > 1) USING (m)),
        f AS (SELECT r, i, CASE WHEN i > lag(i) OVER (PARTITION BY r ORDER BY i) + 200 THEN 1 ELSE 0 END AS new FROM t),
        g AS (SELECT r, i, sum(new) OVER (PARTITION BY r ORDER BY i) AS g FROM f),
        p AS (SELECT r, min(i) AS a, max(i) + 200 AS b FROM g GROUP BY r, g),
        q AS (SELECT r, sum(b - a) AS n_removed, count(*) AS n_spans, list(struct_pack(a := a, b := b) ORDER BY a) AS l FROM p GROUP BY r)
        SELECT doc_id, CAST(length(h) // 2 AS BIGINT) AS n_bytes, CAST(coalesce(n_removed, 0) AS BIGINT) AS n_removed, coalesce(n_spans, 0) AS n_spans,
            CASE WHEN l IS NULL THEN sha256(unhex(h)) ELSE sha256(unhex(concat(
                array_to_string(list_transform(range(1, len(l) + 1), lambda x: substr(h, 2 * (CASE WHEN x = 1 THEN 0 ELSE l[x - 1].b END) + 1, 2 * (l[x].a - (CASE WHEN x = 1 THEN 0 ELSE l[x - 1].b END)))), ''),
                substr(h, 2 * l[len(l)].b + 1)))) END AS kept_sha256
        FROM d LEFT JOIN q USING (r)""",
    "op9_ngram_jaccard": f"""
        WITH RECURSIVE w AS (
            SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), {WHITE}), lambda x: x <> '') AS l FROM documents),
        s AS (
            SELECT doc_id, CASE WHEN len(l) = 0 THEN [] WHEN len(l) < 4 THEN [array_to_string(l, ' ')]
                ELSE list_distinct(list_transform(range(1, len(l) - 2), lambda i: array_to_string(l[i:i + 3], ' '))) END AS s FROM w),
        g AS (SELECT doc_id, len(s) AS n, unnest(s) AS h FROM s),
        c AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k, any_value(a.n) AS na, any_value(b.n) AS nb
            FROM g a JOIN g b ON a.h = b.h AND a.doc_id < b.doc_id GROUP BY 1, 2),
        e AS (SELECT a, b FROM c WHERE 100 * k >= 85 * (na + nb - k)),
        u AS (SELECT a, b FROM e UNION ALL SELECT b, a FROM e),
        r AS (SELECT doc_id AS id, doc_id AS c FROM documents UNION SELECT u.b, r.c FROM r JOIN u ON r.id = u.a)
        SELECT s.doc_id, CAST(len(s.s) AS BIGINT) AS n_shingles, min(r.c) AS component_id FROM s JOIN r ON r.id = s.doc_id GROUP BY s.doc_id, s.s""",
    "op3_exact_dedup": f"""
        WITH t AS (SELECT doc_id, sha256(regexp_replace(coalesce(text, ''), {WHITE}, ' ', 'g')) AS text_sha256 FROM documents)
        SELECT doc_id, min(doc_id) OVER w AS keep_id, count(*) OVER w AS group_size, doc_id = min(doc_id) OVER w AS kept, text_sha256
        FROM t WINDOW w AS (PARTITION BY text_sha256)""",
}


def _compaction_sql(rounds: int = 12, fan: int = 4, base: int = 256 << 10, target: int = 32 << 20) -> str:
    """The same rounds as CTEs."""
    tier = " + ".join(f"(b >= {base * fan**k})::INT" for k in range(20))
    out = ["a AS (SELECT doc_id, coalesce(doc_id // 256, -1) AS shard, coalesce(strlen(text), 0) AS b, sha256(text) AS text_sha256 FROM documents)", "s0 AS (SELECT shard, shard AS into_, sum(b) AS b FROM a GROUP BY 1, 2)"]
    for i in range(rounds):
        out += [
            f"g{i} AS (SELECT into_, CASE WHEN sum(b) >= {target} THEN -1 ELSE 0 END AS full_, sum(b) AS b FROM s{i} GROUP BY 1)",
            f"t{i} AS (SELECT into_, CASE WHEN full_ < 0 THEN -1 ELSE {tier} END AS tier, into_ // 4096 AS seg FROM g{i})",
            f"r{i} AS (SELECT into_, tier, seg, (row_number() OVER (PARTITION BY tier, seg ORDER BY into_) - 1) // {fan} AS run FROM t{i})",
            f"m{i} AS (SELECT into_, CASE WHEN tier >= 0 AND count(*) OVER w = {fan} THEN min(into_) OVER w ELSE into_ END AS to_ FROM r{i} WINDOW w AS (PARTITION BY tier, seg, run))",
            f"s{i + 1} AS (SELECT shard, to_ AS into_, b FROM s{i} JOIN m{i} USING (into_))",
        ]
    return "WITH " + ", ".join(out) + f""", z AS (SELECT into_, sum(b) AS shard_bytes, count(*) AS arrivals FROM s{rounds} GROUP BY 1)
        SELECT doc_id, into_ AS shard, count(*) OVER (PARTITION BY into_) AS shard_rows, CAST(shard_bytes AS BIGINT) AS shard_bytes, arrivals, text_sha256
        FROM a JOIN s{rounds} USING (shard) JOIN z USING (into_)"""


ORACLE["op10_compaction"] = _compaction_sql()
