"""Deterministic query workloads; choices by integer hashing, so SQL can repeat them."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from ..operators.ranks import ranked
from ..operators.segment import slide_segments

PRIME_A, PRIME_B, MODULUS = 1_000_003, 7919, 2_147_483_647


def excerpt_queries(lines: DataFrame, count: int = 100, fraction: float | None = 1 / 8, beats: int | None = None, salt: int = 1, least: int = 8) -> DataFrame:
    """(query_id, version, line, truth_id): exact excerpts of `fraction` of a piece (or `beats` long).

    Query i takes the piece at place (i * 1000003 + salt) mod N of the pieces long enough, in order of id, and starts at
    (i * 7919 + salt * 104729) mod (number of starts). Only the chosen pieces' lines are read in full.
    """
    able = lines.where(F.size("line") >= 2 * least)
    ids = able.select("piece_id", F.size("line").alias("size"))
    n = ids.count()
    if n == 0:
        return lines.sparkSession.createDataFrame([], "query_id long, version int, line array<int>, truth_id long")
    spark = lines.sparkSession
    picks = spark.range(count).select(F.col("id").alias("query_id"), F.pmod(F.col("id") * PRIME_A + salt, F.lit(n)).alias("place"))
    chosen = picks.join(ranked(ids, "piece_id"), "place").select("query_id", F.col("piece_id").alias("truth_id"))
    got = able.join(F.broadcast(chosen), able["piece_id"] == F.col("truth_id")).select("query_id", "truth_id", "line")
    length = F.lit(beats) if beats else F.greatest(F.lit(least), F.floor(F.size("line") * F.lit(fraction)).cast("int"))
    start = F.pmod(F.col("query_id") * PRIME_B + salt * 104729, (F.size("line") - length + 1).cast("long")).cast("int")
    return got.select("query_id", F.lit(0).alias("version"), F.slice("line", start + 1, length).alias("line"), "truth_id")


def _hash01(*keys: int) -> np.random.Generator:
    return np.random.default_rng([k & 0xFFFFFFFF for k in keys])


def _runs(line: np.ndarray) -> list[list[int]]:
    out: list[list[int]] = []
    for x in line.tolist():
        if out and out[-1][0] == x:
            out[-1][1] += 1
        else:
            out.append([x, 1])
    return out


def _map_lines(queries: DataFrame, change) -> DataFrame:
    def run(batches):
        for batch in batches:
            ids = batch.column("query_id").to_pylist()
            new = [change(i, np.array(x, np.int64)) for i, x in zip(ids, batch.column("line").to_pylist())]
            at = batch.schema.get_field_index("line")
            yield batch.set_column(at, "line", pa.array([np.asarray(x, np.int32) for x in new], pa.list_(pa.int32())))

    return queries.mapInArrow(run, queries.schema)


def perturb(queries: DataFrame, rate: float, kinds: tuple[str, ...] = ("insert", "delete", "change"), seed: int = 0, top: int = 35) -> DataFrame:
    """round(rate * notes) edits of notes (runs) in each query: inserted, deleted or changed, in turn."""

    def change(qid: int, line: np.ndarray) -> list[int]:
        rng, runs = _hash01(seed, qid, 17), _runs(line)
        for i in range(int(rate * len(runs) + 0.5)):
            kind, at = kinds[i % len(kinds)], int(rng.integers(len(runs))) if runs else 0
            if kind == "insert" or not runs:
                runs.insert(at, [int(rng.integers(top + 1)), int(rng.integers(1, 4))])
            elif kind == "delete" and len(runs) > 1:
                runs.pop(at)
            else:
                runs[at][0] = int((runs[at][0] + 1 + rng.integers(top)) % (top + 1))
        return [p for p, n in runs for _ in range(n)]

    return _map_lines(queries, change)


PROFILES = [(1.0, 0, 0.05), (1.1, 2, 0.05), (0.9, -3, 0.10), (1.2, 0, 0.15), (0.85, 5, 0.25)]  # tempo, key, errors a note


def hummed(queries: DataFrame, profile: int, seed: int = 0, frames: int = 8) -> DataFrame:
    """A singer's version: tempo factor, key offset, per-note pitch errors, frame jitter; taken back to beats by frame medians."""
    tempo, key, error = PROFILES[profile % len(PROFILES)]

    def change(qid: int, line: np.ndarray) -> list[int]:
        rng, out = _hash01(seed, qid, profile), []
        for p, n in _runs(line):
            if rng.random() < error:
                p += int(rng.choice([-2, -1, 1, 2]))
            out += [p + key] * max(1, int(n * tempo + 0.5))
        voiced = np.repeat(np.array(out, float), frames) + rng.normal(0, 0.2, len(out) * frames)
        beats = np.median(voiced.reshape(-1, frames), axis=1)
        return np.floor(beats + 0.5).astype(int).tolist()

    return _map_lines(queries, change)


def passage_queries(benchmark: DataFrame) -> DataFrame:
    """Benchmark passages as letter lines; the truth is a set, so truth_id stays null."""
    from ..functions.pitchline import line_from_text

    return benchmark.select(F.col("item_id").alias("query_id"), F.lit(0).alias("version"), line_from_text(F.col("text")).alias("line"), F.lit(None).cast("long").alias("truth_id"))


def turn_queries(conversations: DataFrame, count: int = 100, salt: int = 1, least: int = 8) -> DataFrame:
    """(query_id, version, line, truth_id): users' turns as letter lines, each asking for its conversation.

    Query i takes the turn at place (i * 1000003 + salt) mod N of the users' turns of at least `least` letters, in order of conversation and turn.
    """
    from ..functions.pitchline import line_from_text

    said = conversations.where((F.col("role") == "user") & F.col("conv_id").isNotNull()).select("conv_id", "turn", line_from_text(F.col("text")).alias("line")).where(F.size("line") >= least)
    placed = ranked(said, "conv_id", "turn", "line").persist()
    n = placed.count()
    if n == 0:
        return conversations.sparkSession.createDataFrame([], "query_id long, version int, line array<int>, truth_id long")
    picks = conversations.sparkSession.range(count).select(F.col("id").alias("query_id"), F.pmod(F.col("id") * PRIME_A + salt, F.lit(n)).alias("place"))
    return placed.join(F.broadcast(picks), "place").select("query_id", F.lit(0).alias("version"), "line", F.col("conv_id").cast("long").alias("truth_id"))


def sampled_segments(lines: DataFrame, width: int, part: int, of: int) -> DataFrame:
    """An exact, repeatable share of the segments, by integer arithmetic on piece and offset."""
    return slide_segments(lines, width).where(F.pmod(F.col("piece_id") * PRIME_B + F.col("off"), F.lit(of)) < part)
