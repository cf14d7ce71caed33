"""Collections C1-C8: lines built from the given tables with integer arithmetic only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, functions as F

from ..functions import pitchline as P
from .tables import days_since, micros, table

ORIGIN_US = 1_704_067_200_000_000  # 2024-01-01
BEAT_US = 6_480_000_000
BEATS = 400
TOP = 35


def event_beats(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(piece_id, beat, pitch): highest pitch of a user's events within each beat."""
    ev = table(spark, sf_dir, "events")
    return (
        ev.where(F.col("ts").isNotNull() & F.col("value").isNotNull() & F.col("user_id").isNotNull())
        .select(F.col("user_id").alias("piece_id"), P.quantize_time(micros("ts"), BEAT_US, ORIGIN_US).alias("beat"), F.least(F.floor(F.col("value") / 10), F.lit(TOP)).cast("int").alias("pitch"))
        .groupBy("piece_id", "beat").agg(F.max("pitch").alias("pitch"))
    )


def events_line(spark, sf_dir):
    return P.beats_to_lines(event_beats(spark, sf_dir), "hold", BEATS)


def supplier_notes(spark, sf_dir):
    li = table(spark, sf_dir, "lineitem")
    return li.select(F.col("l_suppkey").alias("piece_id"), days_since("l_shipdate", "1995-01-01").alias("onset"), F.col("l_linenumber").cast("int").alias("dur"), F.col("l_quantity").cast("int").alias("pitch"), F.col("l_orderkey").alias("voice"))


def supplier_line(spark, sf_dir, rest="hold", pick="highest"):
    return P.beats_to_lines(P.reduce_polyphony(supplier_notes(spark, sf_dir), pick), rest)


def customer_line(spark, sf_dir):
    orders, li = table(spark, sf_dir, "orders"), table(spark, sf_dir, "lineitem")
    notes = orders.select("o_orderkey", "o_custkey", "o_orderdate").join(li.select("l_orderkey", "l_linenumber", "l_quantity", "l_extendedprice"), F.col("o_orderkey") == F.col("l_orderkey"))
    row = F.struct("o_orderdate", "o_orderkey", "l_linenumber", "l_quantity", "l_extendedprice")
    sorted_ = notes.groupBy(F.col("o_custkey").alias("piece_id")).agg(F.sort_array(F.collect_list(row)).alias("notes"))
    line = F.flatten(F.transform("notes", lambda x: F.array_repeat(x["l_quantity"].cast("int"), (1 + x["l_linenumber"] % 4).cast("int"))))
    return sorted_.select("piece_id", line.alias("line"))


def document_letters(spark, sf_dir):
    return table(spark, sf_dir, "documents").select(F.col("doc_id").alias("piece_id"), P.line_from_text(F.col("text")).alias("line"))


def embedding_walk(spark, sf_dir):
    """Running sum of the rounded hundredths, reflected into 0..127."""
    steps = F.transform("embedding", lambda x: F.floor(x.cast("double") * 100 + 0.5).cast("int"))
    total = F.transform(steps, lambda _, i: F.aggregate(F.slice(steps, F.lit(1), i + 1), F.lit(0), lambda a, b: a + b))
    return table(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("piece_id"), F.transform(total, lambda s: F.abs(F.pmod(s, F.lit(254)) - 127)).alias("line"))


def walk_line(seed: Column, length: int = 400, top: int = TOP) -> Column:
    """Bounded random walk from a linear congruential generator: steps -2..2, reflected into 0..top."""
    state = F.transform(F.sequence(F.lit(1), F.lit(length)), lambda i: F.pmod(F.xxhash64(seed, i), F.lit(5)).cast("int") - 2)
    span = 2 * top
    return F.aggregate(
        state, F.struct(F.lit(top // 2).alias("s"), F.array().cast("array<int>").alias("l")),
        lambda a, d: F.struct((a["s"] + d).alias("s"), F.concat(a["l"], F.array((F.lit(top) - F.abs(F.pmod(a["s"] + d, F.lit(span)) - top)).cast("int"))).alias("l")),
    ).getField("l")


def conversation_letters(spark, sf_dir):
    turns = table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("piece_id")).agg(F.sort_array(F.collect_list(F.struct("turn", F.coalesce("text", F.lit("")).alias("text")))).alias("t"))
    return turns.select("piece_id", P.line_from_text(F.array_join(F.transform("t", lambda x: x["text"]), "")).alias("line"))


def strip_html(html: Column) -> Column:
    out = F.regexp_replace(F.coalesce(html, F.lit("")), r"(?is)<(script|style)\b.*?</\1\s*>", " ")
    return F.regexp_replace(F.regexp_replace(out, r"(?s)<[^>]*>", " "), r"&[#0-9A-Za-z]+;", " ")


def page_letters(spark, sf_dir):
    return table(spark, sf_dir, "pages").select(F.col("page_id").alias("piece_id"), P.line_from_text(strip_html(F.col("html"))).alias("line"))


BUILDERS = {"c1": events_line, "c2": supplier_line, "c3": customer_line, "c4": document_letters, "c5": embedding_walk, "c7": conversation_letters, "c8": page_letters}


def collection(spark: SparkSession, sf_dir: str, name: str, **options) -> DataFrame:
    """(piece_id, line). c6 takes n and needs no table."""
    if name == "c6":
        from .walks import walks

        return walks(spark, **options)
    return BUILDERS[name](spark, sf_dir, **options)
