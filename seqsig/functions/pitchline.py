"""From curves, notes and texts to pitch lines (one integer a beat)."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window, functions as F

FLAT = "[^a-z]"


def quantize_pitch(value: Column, unit: str = "semitone") -> Column:
    """Hz or a real pitch to the nearest semitone; half up; null stays null."""
    semis = 12 * F.log2(value / 440.0) + 69 if unit == "hz" else value
    return F.floor(semis + 0.5).cast("int")


def quantize_time(us: Column, beat_us: int, origin_us: int = 0) -> Column:
    """Whole beats since the origin, from microseconds."""
    return F.floor((us - F.lit(origin_us)) / F.lit(beat_us)).cast("int")


def frames_to_beats(frames: DataFrame, frames_per_beat: int, how: str = "median") -> DataFrame:
    """Frame curve to beat curve: median (or mean) of the voiced frames of each beat; an unvoiced beat has no row."""
    beat = F.floor(F.col("frame") / frames_per_beat).cast("int")
    agg = F.median("value") if how == "median" else F.avg("value")
    return frames.where(F.col("value").isNotNull()).groupBy("piece_id", beat.alias("beat")).agg(agg.alias("value"))


def reduce_polyphony(notes: DataFrame, pick: str = "highest") -> DataFrame:
    """At each sounding beat one pitch: highest, lowest, latest (onset) or longest note; ties by the higher pitch."""
    each = notes.where("dur > 0").select("piece_id", F.explode(F.expr("sequence(onset, onset + dur - 1)")).alias("beat"), "pitch", "onset", "dur")
    best = {
        "highest": F.max("pitch"),
        "lowest": F.min("pitch"),
        "latest": F.max_by("pitch", F.struct("onset", "pitch")),
        "longest": F.max_by("pitch", F.struct("dur", "pitch")),
    }[pick]
    return each.groupBy("piece_id", "beat").agg(best.cast("int").alias("pitch"))


def line_of_notes(notes: Column, end: Column | None = None) -> Column:
    """Sorted array of (beat, pitch) to a line in which every note sounds until the next one (or `end`)."""
    runs = F.transform(
        notes,
        lambda x, i: F.array_repeat(x["pitch"], F.greatest(F.coalesce(F.get(notes, i + 1).getField("beat"), end if end is not None else x["beat"] + 1) - x["beat"], F.lit(0))),
    )
    return F.flatten(runs)


def beats_to_lines(beats: DataFrame, rest: str = "hold", end: int | None = None, rest_symbol: int = -1) -> DataFrame:
    """(piece_id, beat, pitch), one row a beat at most, to lines that start at the first note.

    rest: 'hold' lengthens the note before a gap, 'drop' closes the gap, 'symbol' fills it.
    """
    own = F.sort_array(F.collect_list(F.struct("beat", "pitch"))).alias("notes")
    rows = beats.where(F.col("pitch").isNotNull()).groupBy("piece_id").agg(own)
    if rest == "drop":
        line = F.transform("notes", lambda x: x["pitch"])
    elif rest == "hold":
        line = line_of_notes(F.col("notes"), F.lit(end) if end is not None else None)
    else:
        def filled(x, i):
            gap = F.coalesce(F.get(F.col("notes"), i + 1).getField("beat"), F.lit(end) if end is not None else x["beat"] + 1) - x["beat"] - 1
            return F.concat(F.array(x["pitch"]), F.array_repeat(F.lit(rest_symbol), F.greatest(gap, F.lit(0))))
        line = F.flatten(F.transform("notes", filled))
    return rows.select("piece_id", F.transform(line, lambda p: p.cast("int")).alias("line"))


def merge_runs(notes: DataFrame) -> DataFrame:
    """Neighbouring notes of one pitch and without a gap between become one, durations added (gaps and islands)."""
    w = Window.partitionBy("piece_id").orderBy("onset")
    new = (F.col("pitch") != F.lag("pitch").over(w)) | (F.col("onset") != F.lag(F.col("onset") + F.col("dur")).over(w))
    marked = notes.withColumn("run", F.sum(F.coalesce(new, F.lit(True)).cast("int")).over(w))
    return marked.groupBy("piece_id", "run").agg(F.min("onset").alias("onset"), F.sum("dur").cast("int").alias("dur"), F.first("pitch").alias("pitch")).drop("run")


def collapse(line: Column) -> Column:
    """The line without repeats of neighbours."""
    return F.filter(line, lambda x, i: (i == 0) | (x != F.get(line, i - 1)))


def runs_of(line: Column) -> Column:
    """Line to array of (pitch, beats)."""
    starts = F.filter(F.sequence(F.lit(0), F.size(line) - 1), lambda i: (i == 0) | (F.get(line, i) != F.get(line, i - 1)))
    made = F.transform(starts, lambda i, k: F.struct(F.get(line, i).alias("pitch"), (F.coalesce(F.get(starts, k + 1), F.size(line)) - i).alias("beats")))
    return F.when(F.size(line) > 0, made).otherwise(F.array().cast("array<struct<pitch:int,beats:int>>"))


def expand_runs(runs: Column) -> Column:
    return F.flatten(F.transform(runs, lambda r: F.array_repeat(r["pitch"], r["beats"])))


def rescale_tempo(runs: Column, ratio: float) -> Column:
    """Durations times a tempo factor, at least one beat."""
    return F.transform(runs, lambda r: F.struct(r["pitch"].alias("pitch"), F.greatest(F.lit(1), F.floor(r["beats"] * F.lit(ratio) + 0.5).cast("int")).alias("beats")))


def line_from_text(text: Column) -> Column:
    """Letters a-z (lower-cased) as 0..25, one a beat; everything else is skipped; null and empty give an empty line."""
    letters = F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), FLAT, "")
    return F.when(F.length(letters) > 0, F.transform(F.split(letters, ""), lambda c: F.ascii(c) - 97)).otherwise(F.array().cast("array<int>"))


def transpose(line: Column, mode: str = "none", key: int = 0) -> Column:
    """Shift by nothing, so that the first note is 0, so that the median is 0, or by a given key."""
    if mode == "none":
        return line
    if mode == "first":
        return F.transform(line, lambda x: x - F.get(line, F.lit(0)))
    if mode == "median":
        return F.transform(line, lambda x: x - F.get(F.array_sort(line), F.floor((F.size(line) - 1) / 2).cast("int")))
    if mode == "key":
        return F.transform(line, lambda x: x + F.lit(key))
    raise ValueError(mode)
