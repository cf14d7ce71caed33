"""Joins on time that Spark has no operator for, as compositions of built-in ones."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window, functions as F


def asof(probes: DataFrame, facts: DataFrame, key: str, at: str, values: list[str]) -> DataFrame:
    """Each probe (key, at) with the values of the last fact at or before it: one union and one window, one shuffle by key."""
    cols = [F.lit(0).alias("_probe"), *(F.col(v) for v in values)]
    known = facts.select(key, at, *cols)
    asked = probes.select(key, at, F.lit(1).alias("_probe"), *(F.lit(None).cast(dict(facts.dtypes)[v]).alias(v) for v in values))
    w = Window.partitionBy(key).orderBy(at, "_probe").rowsBetween(Window.unboundedPreceding, 0)
    row = F.last(F.when(F.col("_probe") == 0, F.struct(*values)), ignorenulls=True).over(w)
    return known.unionByName(asked).withColumn("_v", row).where("_probe = 1").select(key, at, *(F.col("_v").getField(v).alias(v) for v in values))


def sounding_at(notes: DataFrame, beats: DataFrame, bin_beats: int = 16) -> DataFrame:
    """(piece_id, beat, pitch) of the notes that sound at given beats: interval join by bins, an equi-join with a residual filter."""
    spread = notes.where("dur > 0").withColumn("bin", F.explode(F.sequence(F.floor(F.col("onset") / bin_beats), F.floor((F.col("onset") + F.col("dur") - 1) / bin_beats))))
    asked = beats.withColumn("bin", F.floor(F.col("beat") / bin_beats))
    return asked.join(spread, ["piece_id", "bin"]).where((F.col("onset") <= F.col("beat")) & (F.col("beat") < F.col("onset") + F.col("dur"))).select("piece_id", "beat", "pitch")


def overlapping_pairs(notes: DataFrame, bin_beats: int = 16) -> DataFrame:
    """(piece_id, a, b) of notes (voice, onset) that sound together; each pair once, in the bin where the later one starts."""
    base = notes.where("dur > 0").select("piece_id", "voice", "onset", "dur", "pitch")
    wide = base.withColumn("bin", F.explode(F.sequence(F.floor(F.col("onset") / bin_beats), F.floor((F.col("onset") + F.col("dur") - 1) / bin_beats))))
    late = base.withColumn("bin", F.floor(F.col("onset") / bin_beats))
    left, right = wide.alias("x"), late.alias("y")
    before = F.struct("x.onset", "x.voice", "x.pitch", "x.dur") < F.struct("y.onset", "y.voice", "y.pitch", "y.dur")
    cond = (F.col("x.piece_id") == F.col("y.piece_id")) & (F.col("x.bin") == F.col("y.bin")) & (F.col("y.onset") < F.col("x.onset") + F.col("x.dur")) & before
    return left.join(right, cond).select(F.col("x.piece_id").alias("piece_id"), F.col("x.voice").alias("voice_a"), F.col("x.onset").alias("onset_a"), F.col("y.voice").alias("voice_b"), F.col("y.onset").alias("onset_b"))
