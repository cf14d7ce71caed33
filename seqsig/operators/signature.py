"""Count signatures: how many of a piece's segments fall into each cluster."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, functions as F

from .cluster import Codebook
from .segment import distinct_windows, line_slices, segment_count, shifted_versions, slide_segments


def build_signatures(assigned: DataFrame, keys: tuple[str, ...] = ("piece_id",)) -> DataFrame:
    """(keys, cid, n) from assigned segments."""
    return assigned.groupBy(*keys, "cid").agg(F.count(F.lit(1)).cast("int").alias("n"))


def piece_stats(lines: DataFrame, width: int, step: int = 1, keys: tuple[str, ...] = ("piece_id",)) -> DataFrame:
    """(keys, n_beats, n_segments)."""
    return lines.select(*keys, F.size("line").alias("n_beats"), segment_count(F.size("line"), width, step).alias("n_segments"))


def encode_lines(lines: DataFrame, book: Codebook, step: int = 1, keys: tuple[str, ...] = ("piece_id",), shifts: int = 1) -> DataFrame:
    """Lines straight to postings (keys, cid, n): windows, assignment and counts in one narrow stage.

    Windows are cut inside the kernel and each distinct one of a batch is measured once, so neither the W-fold
    explosion nor a dictionary join is shuffled. shifts > 1 adds a column version: copy j drops the first j beats.
    """
    if book.ids is not None:
        return _encode_identity(lines, book, step, keys, shifts)
    kinds = dict(lines.dtypes)
    shipped = lines.sparkSession.sparkContext.broadcast(book)
    names = [*keys, *["version"] * (shifts > 1), "cid", "n"]
    fields = ", ".join([*(f"`{k}` {kinds[k]}" for k in keys), *["version int"] * (shifts > 1), "cid int", "n int"])

    def run(batches):
        b = shipped.value
        width = b.width
        for batch in line_slices(batches, (1 << 20) // shifts):
            flat = batch.column("line")
            flat = flat.fill_null([]) if flat.null_count else flat
            size = np.diff(flat.offsets.to_numpy())
            values = flat.flatten().to_numpy(zero_copy_only=False)
            begin = np.cumsum(size) - size
            rows, version, start = [], [], []
            for j in range(shifts):
                count = np.maximum(0, (size - j - width) // step + 1)
                rows.append(np.repeat(np.arange(len(size)), count))
                version.append(np.full(len(rows[-1]), j))
                start.append(np.repeat(begin + j, count) + step * (np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count)))
            row, ver, start = np.concatenate(rows), np.concatenate(version), np.concatenate(start)
            if len(row):
                segs, at = distinct_windows(values, start, width)
                cell, n = np.unique((row * shifts + ver) * b.size + b.assign(segs)[0][at], return_counts=True)
                cell = np.stack([cell // b.size // shifts, cell // b.size % shifts, cell % b.size])
            else:
                cell, n = np.zeros((3, 0), np.int64), np.zeros(0, np.int64)
            cols = [batch.column(k).take(pa.array(cell[0])) for k in keys]
            cols += [pa.array(cell[1], pa.int32())] * (shifts > 1) + [pa.array(cell[2], pa.int32()), pa.array(n, pa.int32())]
            yield pa.RecordBatch.from_arrays(cols, names=names)

    return lines.select(*keys, "line").mapInArrow(run, fields)


def _encode_identity(lines: DataFrame, book: Codebook, step: int, keys: tuple[str, ...], shifts: int) -> DataFrame:
    """The same by a join with the ids of all segments; unknown segments share the id -1."""
    if shifts > 1:
        lines, keys = shifted_versions(lines.select(*keys, "line"), shifts), (*keys, "version")
    found = slide_segments(lines, book.width, step, keys).groupBy(*keys, "seg").agg(F.count(F.lit(1)).alias("n"))
    known = found.join(book.ids.select("seg", "cid"), "seg", "left")
    return known.groupBy(*keys, F.coalesce("cid", F.lit(-1)).alias("cid")).agg(F.sum("n").cast("int").alias("n"))


def to_sparse(postings: DataFrame, keys: tuple[str, ...] = ("piece_id",)) -> DataFrame:
    """(keys, sig map<int,int>)."""
    return postings.groupBy(*keys).agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("cid", "n")))).alias("sig"))


def to_dense(postings: DataFrame, size: int, keys: tuple[str, ...] = ("piece_id",)) -> DataFrame:
    """(keys, sig array<int> of length size)."""
    return to_sparse(postings, keys).withColumn("sig", dense_of(F.col("sig"), size))


def dense_of(sig: Column, size: int) -> Column:
    return F.transform(F.sequence(F.lit(0), F.lit(size - 1)), lambda i: F.coalesce(F.element_at(sig, i), F.lit(0)))


def to_postings(dense: DataFrame, keys: tuple[str, ...] = ("piece_id",)) -> DataFrame:
    return dense.select(*keys, F.posexplode("sig").alias("cid", "n")).where("n > 0")
