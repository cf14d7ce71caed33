"""Signatures of growing lines under Structured Streaming.

State per piece: the pitch that sounds, the beat it began, and the last W - 1
closed beats. A note's length is known only when the next one arrives, so a
stream emits windows up to the last closed beat; closing the line (see
`close_at`) makes stream and batch agree. Notes older than the sounding one are
late and dropped, as are those before the watermark.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, functions as F
from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

from ..operators.cluster import Codebook
from ..sources.collections import BEAT_US, BEATS, ORIGIN_US, TOP

START = f"{ORIGIN_US % BEAT_US // 1_000_000} seconds"  # beats count from the collection's origin, not from 1970
OUT = "piece_id long, cid int, n int"
STATE = "pitch int, beat int, tail array<int>"


def event_stream(spark: SparkSession, sf_dir: str, files_per_trigger: int = 1, glob: str = "event[s].parquet") -> DataFrame:
    """Events as a file stream, their time as a zoned timestamp."""
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_trigger).parquet(f"{sf_dir}/{glob}").withColumn("ts", F.col("ts").cast("timestamp"))


def notes_of(events: DataFrame) -> DataFrame:
    """(piece_id, beat, pitch, ts)."""
    us = F.unix_micros("ts")
    return events.select(F.col("user_id").alias("piece_id"), F.floor((us - ORIGIN_US) / BEAT_US).cast("int").alias("beat"), F.least(F.floor(F.col("value") / 10), F.lit(TOP)).cast("int").alias("pitch"), "ts")


def _closed(state: tuple | None, notes: list[tuple[int, int]]) -> tuple[tuple | None, list[int]]:
    """New state (pitch, beat) and the beats that got closed, for one piece's notes sorted by beat."""
    out: list[int] = []
    for beat, pitch in notes:
        if state is None:
            state = (pitch, beat)
        elif beat == state[1]:
            state = (max(pitch, state[0]), beat)
        elif beat > state[1]:
            out += [state[0]] * (beat - state[1])
            state = (pitch, beat)
    return state, out


def signature_stream(notes: DataFrame, book: Codebook, close_at: int | None = None) -> DataFrame:
    """Stream of posting increments (piece_id, cid, n): only windows that are new. close_at: a row with this beat ends a line."""
    width = book.width
    shipped = notes.sparkSession.sparkContext.broadcast(book)

    def update(key, pdfs: Iterator[pd.DataFrame], state: GroupState):
        rows = sorted((int(b), int(p)) for pdf in pdfs for b, p in zip(pdf["beat"], pdf["pitch"]))
        now, tail = (None, []) if not state.exists else ((state.get[0], state.get[1]), list(state.get[2]))
        now, closed = _closed(now, rows)
        line = np.array(tail + closed, np.int32)
        if now is not None:
            state.update((now[0], now[1], line[max(0, len(line) - width + 1) :].tolist()))
        if len(line) >= width:
            cid, n = np.unique(shipped.value.assign(np.lib.stride_tricks.sliding_window_view(line, width))[0], return_counts=True)
            yield pd.DataFrame({"piece_id": key[0], "cid": cid.astype(np.int32), "n": n.astype(np.int32)})

    return notes.select("piece_id", "beat", "pitch").groupBy("piece_id").applyInPandasWithState(update, OUT, STATE, "append", GroupStateTimeout.NoTimeout)


def closing_rows(pieces: DataFrame, at: int = BEATS) -> DataFrame:
    """One closing note a piece, to be streamed last."""
    return pieces.select("piece_id", F.lit(at).alias("beat"), F.lit(0).alias("pitch")).distinct()


def merge_batches(path: str):
    """foreachBatch sink that is idempotent: a batch's increments go to a folder of its own, replaced if the batch is repeated."""

    def write(batch: DataFrame, batch_id: int) -> None:
        batch.write.mode("overwrite").parquet(f"{path}/batch={batch_id:08d}")

    return write


def merged_postings(spark: SparkSession, path: str) -> DataFrame:
    """Postings from all increments so far."""
    return spark.read.option("basePath", path).parquet(path).groupBy("piece_id", "cid").agg(F.sum("n").cast("int").alias("n"))


def run_available(stream: DataFrame, sink, checkpoint: str, mode: str = "append") -> None:
    """Drive a stream over all available input into a foreachBatch sink; the checkpoint is a shared folder, where a restart goes on."""
    query = stream.writeStream.outputMode(mode).trigger(availableNow=True).option("checkpointLocation", checkpoint).foreachBatch(sink).start()
    query.awaitTermination()


def run_to_table(stream: DataFrame, at: str, mode: str = "append", keys: tuple[str, ...] = ()) -> DataFrame:
    """A stream's result as a table below the shared folder `at`: nothing is gathered on the driver.

    'append': all rows. 'update': of each key the row of its last batch, so closed windows may leave the state.
    'complete': the rows of the last batch.
    """
    run_available(stream, merge_batches(f"{at}/rows"), f"{at}/checkpoint", mode)
    rows = stream.sparkSession.read.schema(stream.schema.add("batch", "long")).option("basePath", f"{at}/rows").parquet(f"{at}/rows")
    if mode == "update":
        rest = [c for c in rows.columns if c not in keys and c != "batch"]
        return rows.groupBy(*keys).agg(*(F.max_by(c, "batch").alias(c) for c in rest))
    if mode == "complete":
        rows = rows.join(F.broadcast(rows.agg(F.max("batch").alias("batch"))), "batch", "left_semi")
    return rows.drop("batch")


def tumbling(events: DataFrame, width: str = "6480 seconds", late: str = "1 day") -> DataFrame:
    """Notes a beat and user."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, startTime=START), "user_id").agg(F.count(F.lit(1)).alias("notes"))


def sliding(events: DataFrame, width: str = "51840 seconds", step: str = "6480 seconds", late: str = "1 day") -> DataFrame:
    """Events within each W-beat window (W = 8), every beat."""
    return events.withWatermark("ts", late).groupBy(F.window("ts", width, step, START)).agg(F.count(F.lit(1)).alias("notes"))


def sessions(events: DataFrame, gap: str = "12 hours", late: str = "1 day") -> DataFrame:
    """A user's bursts of notes."""
    return events.withWatermark("ts", late).groupBy(F.session_window("ts", gap), "user_id").agg(F.count(F.lit(1)).alias("notes"))


def deduplicated(events: DataFrame, late: str = "1 day") -> DataFrame:
    """Redelivered events once."""
    return events.withWatermark("ts", late).dropDuplicatesWithinWatermark(["event_id"])
