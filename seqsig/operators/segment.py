"""Cutting lines into windows."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window, functions as F

from ..functions.distance import distinct_keys, row_keys


def segment_count(n, width: int, step: int):
    """Number of windows of a line of n beats (Python int or Column); no padded tail."""
    if isinstance(n, Column):
        return F.greatest(F.lit(0), F.floor((n - width) / step) + 1).cast("int")
    return max(0, (n - width) // step + 1)


def slide_segments(lines: DataFrame, width: int = 8, step: int = 1, keep: tuple[str, ...] = ("piece_id",)) -> DataFrame:
    """Every window of `width` beats at each multiple of `step`: keep columns, off, seg. Narrow: no shuffle."""
    able = lines.where(F.size("line") >= width)
    offs = F.sequence(F.lit(0), F.size("line") - width, F.lit(step))
    return able.select(*keep, F.explode(offs).alias("off"), "line").select(*keep, "off", F.slice("line", F.col("off") + 1, width).alias("seg"))


def slide_segments_rows(beats: DataFrame, width: int = 8, step: int = 1) -> DataFrame:
    """The same from (piece_id, beat, pitch) rows, one a beat, for pieces too long for one array."""
    order = Window.partitionBy("piece_id").orderBy("beat")
    rows = beats.withColumn("off", F.row_number().over(order) - 1).withColumn("seg", F.collect_list("pitch").over(order.rowsBetween(0, width - 1)))
    return rows.where((F.size("seg") == width) & (F.col("off") % step == 0)).select("piece_id", "off", "seg")


def segments_at(lines: DataFrame, boundaries: str, width: int | None = None) -> DataFrame:
    """Segments between given offsets (array column); resampled to `width` beats if asked."""
    cut = F.col(boundaries)
    stop = lambda i: F.coalesce(F.get(cut, i + 1), F.size("line"))
    parts = F.transform(cut, lambda a, i: F.struct(a.cast("int").alias("off"), F.slice(F.col("line"), a + 1, F.greatest(stop(i) - a, F.lit(0))).alias("seg")))
    out = lines.select("piece_id", F.explode(parts).alias("p")).select("piece_id", "p.off", "p.seg").where(F.size("seg") > 0)
    if width:
        out = out.withColumn("seg", F.transform(F.sequence(F.lit(0), F.lit(width - 1)), lambda i: F.get(F.col("seg"), F.floor(i * F.size("seg") / width).cast("int"))))
    return out


def shifted_versions(queries: DataFrame, step: int) -> DataFrame:
    """`step` copies of each query; copy j drops the first j beats."""
    rest = [c for c in queries.columns if c not in ("version", "line")]
    return queries.select(*rest, F.explode(F.sequence(F.lit(0), F.lit(step - 1))).alias("version"), "line").withColumn("line", F.expr("slice(line, version + 1, greatest(size(line) - version, 0))"))


def segment_dictionary(segments: DataFrame) -> DataFrame:
    """Distinct segments with their number of occurrences."""
    return segments.groupBy("seg").agg(F.count(F.lit(1)).alias("weight"))


def distinct_windows(values: np.ndarray, start: np.ndarray, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(segs, at): the distinct windows of `width` values that begin at the given places, and each one's place among them."""
    windows = np.lib.stride_tricks.sliding_window_view(values, width)
    key = row_keys([values[i : len(values) - width + 1 + i] for i in range(width)])
    if key is not None:  # sorting numbers takes a fraction of sorting rows of bytes
        first, at = distinct_keys(key[start])
        return windows[start[first]], at
    windows = np.ascontiguousarray(windows[start])
    distinct, at = np.unique(windows.view(np.dtype((np.void, windows.dtype.itemsize * width))).ravel(), return_inverse=True)
    return distinct.view(windows.dtype).reshape(-1, width), at


def line_slices(batches, windows: int = 1 << 18):
    """The batches' rows, not many more than `windows` beats at a time: kernels hold several numbers a window, and a batch is bounded by rows only."""
    for batch in batches:
        ends = batch.column("line").offsets.to_numpy()
        at = 0
        while at < batch.num_rows:
            stop = max(at + 1, int(np.searchsorted(ends, ends[at] + windows, "right")) - 1)
            yield batch.slice(at, stop - at)
            at = stop


def line_dictionary(lines: DataFrame, width: int = 8, step: int = 1, even: bool = False) -> DataFrame:
    """(seg, weight): segment_dictionary(slide_segments(lines, width, step)); windows of some lines are cut and counted in the kernel, so only their distinct ones are shuffled.

    even: dealt to one task a core as by spread(), while they are short keys.
    """

    def run(batches):
        for batch in line_slices(batches):
            flat = batch.column("line")
            flat = flat.fill_null([]) if flat.null_count else flat
            size, values = np.diff(flat.offsets.to_numpy()), flat.flatten().to_numpy(zero_copy_only=False)
            count = np.maximum(0, (size - width) // step + 1)
            before = np.cumsum(count) - count
            start = np.repeat(np.cumsum(size) - size, count) + step * (np.arange(count.sum()) - np.repeat(before, count))
            if len(start):
                distinct, at = distinct_windows(values, start, width)
                yield from pa.Table.from_arrays([window_bytes(distinct), pa.array(np.bincount(at), pa.int64())], names=["key", "weight"]).to_batches()

    def back(batches):
        for batch in batches:
            segs, order = windows_of(batch.column("key"), width)
            segs = pa.ListArray.from_arrays(pa.array(np.arange(len(segs) + 1) * width, pa.int32()), pa.array(segs.ravel()))
            yield pa.RecordBatch.from_arrays([segs, batch.column("weight").take(pa.array(order))], names=["seg", "weight"])

    small = dict(lines.dtypes)["line"] in ("array<tinyint>", "array<smallint>")
    found = lines.select("line" if small else F.col("line").cast("array<int>").alias("line")).mapInArrow(run, "key binary, weight long")
    counted = found.groupBy("key").agg(F.sum("weight").alias("weight"))
    return (spread(counted, "key") if even else counted).mapInArrow(back, "seg array<int>, weight long")


def window_bytes(segs: np.ndarray) -> pa.ChunkedArray:
    """A key of each row, in their order: a byte a value where all values of the row fit one, else four bytes a value."""
    width, fits = segs.shape[1], ((segs >= -128) & (segs < 128)).all(1)
    size = np.where(fits, width, 4 * width)
    data = np.zeros(int(size.sum()), np.uint8)
    begin = np.cumsum(size) - size
    if fits.any():
        data[begin[fits, None] + np.arange(width)] = segs[fits].astype(np.int8).view(np.uint8).reshape(-1, width)
    if not fits.all():
        data[begin[~fits, None] + np.arange(4 * width)] = np.ascontiguousarray(segs[~fits].astype("<i4")).view(np.uint8).reshape(-1, 4 * width)
    offsets = pa.py_buffer(np.r_[0, np.cumsum(size)].astype(np.int32))
    return pa.chunked_array([pa.Array.from_buffers(pa.binary(), len(segs), [None, offsets, pa.py_buffer(data)])])


def windows_of(keys: pa.Array, width: int) -> tuple[np.ndarray, np.ndarray]:
    """(segs, places): the rows of window_bytes, those of one byte a value first, and the place that each has among the keys."""
    offsets = np.frombuffer(keys.buffers()[1], np.int32)[keys.offset : keys.offset + len(keys) + 1]
    data, size = np.frombuffer(keys.buffers()[2] or b"", np.uint8), np.diff(offsets)
    one, four = np.flatnonzero(size == width), np.flatnonzero(size != width)
    short = data[offsets[one, None] + np.arange(width)].view(np.int8).astype(np.int32).reshape(-1, width)
    long = data[offsets[four, None] + np.arange(4 * width)].view("<i4").astype(np.int32).reshape(-1, width)
    return np.concatenate([short, long]), np.concatenate([one, four])


def spread(df: DataFrame, key: str) -> DataFrame:
    """Rows dealt to one task a core, for kernels that take long over few bytes (Spark joins small partitions to one task).

    By a hash of their own: Spark drops a repartition by a column that the rows are already dealt by.
    """
    return df.repartition(df.sparkSession.sparkContext.defaultParallelism, F.xxhash64(F.col(key)))
