"""Shared plumbing of the training-data operators.

Most of them follow one pattern, the *block/owner exchange*: rows are dealt to
blocks of bounded size by a hash; a block reduces its rows to distinct keys and
sends each owner (a bucket of the key space) one compressed blob; the owner
answers with one blob per block, aligned with what the block sent. A key that a
third of all rows share costs one entry per block, and only blobs, never texts,
travel between the passes. A blob holds a key at least, so however many blocks
and owners there are, blobs do not outnumber the keys that the blocks send; with
less than a few keys a blob (beyond some 10 TB at 4 MB a block) it is their
overhead of some 60 bytes that is paid.
"""

from __future__ import annotations

import ctypes
import math
import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame, SparkSession, functions as F

BLOB = "block int, bucket int, body binary"
SPACE = "\x20\x09\x0a\x0b\x0c\x0d"
LOWER = bytes.maketrans(bytes(range(65, 91)), bytes(range(97, 123)))


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share; one of our own only where the session names none (tests)."""
    sc = spark.sparkContext
    told = sc.getConf().get("spark.checkpoint.dir") or sc.getCheckpointDir()
    if not told:
        sc.setCheckpointDir(tempfile.mkdtemp(prefix="seqsig-ckpt-"))
        told = sc.getCheckpointDir()
    return told.rstrip("/")


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Cut lineage by a table in the shared folder; deleted when the session ends."""
    spark = df.sparkSession
    where = f"{shared_dir(spark)}/seqsig-{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(where)
    jvm = spark.sparkContext._jvm
    path = jvm.org.apache.hadoop.fs.Path(where)
    path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).deleteOnExit(path)
    return spark.read.schema(df.schema).parquet(where)


_HELD: dict[tuple, object] = {}


def held(*key, make: Callable):
    """One made object a worker process, kept between the tasks of one operator and dropped when another needs the worker."""
    if key not in _HELD:
        _HELD.clear()
        _HELD[key] = make()
    return _HELD[key]


def trim() -> None:
    """Give freed memory back to the system: workers outlive tasks, and an executor's share is counted over all of them."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library than glibc
        pass


def lean(run: Callable[[Iterator], Iterator], holds: bool = False) -> Callable[[Iterator], Iterator]:
    """A mapInArrow function that starts without other operators' objects and leaves no freed memory behind."""

    def task(batches):
        if not holds:
            _HELD.clear()
        try:
            yield from run(batches)
        finally:
            trim()

    return task


def lean_group(run: Callable) -> Callable:
    """The same for applyInArrow functions of one table."""

    def task(table):
        _HELD.clear()
        out = run(table)
        trim()
        return out

    return task


def lean_pair(run: Callable) -> Callable:
    """The same for applyInArrow functions of two tables."""

    def task(left, right):
        _HELD.clear()
        out = run(left, right)
        trim()
        return out

    return task


def input_bytes(df: DataFrame) -> int:
    """Bytes of the files behind df from the planner's statistics; a scan only where those are unknown."""
    known = int(str(df._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    if known < 1 << 50:
        return known
    texts = [F.coalesce(F.sum(F.octet_length(c)), F.lit(0)) for c, kind in df.dtypes if kind == "string"]
    return int(df.agg(sum(texts, F.lit(0)).alias("n")).first()["n"])


def block_count(df: DataFrame, bytes_per_block: int = 4 << 20, least: int = 8) -> int:
    """Blocks grow with the input, so a block's memory does not."""
    return max(least, math.ceil(input_bytes(df) / bytes_per_block))


def row_keys(id_col: str = "doc_id", text_col: str = "text") -> tuple:
    """Two 64-bit hashes of a row's id and text: rows that agree in both hold the same id and text."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    return F.xxhash64(F.col(id_col).cast("long"), text), F.xxhash64(F.lit(2), text, F.col(id_col).cast("long"))


def spread_blocks(df: DataFrame, blocks: int, a_task: int = 16) -> DataFrame:
    """df dealt by block to so many tasks that each has a_task blocks or so, where the session's number of tasks would give more."""
    tasks = -(-blocks // a_task)
    return df.repartition(tasks, "block") if tasks > int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")) else df


def dealt(docs: DataFrame, blocks: int, id_col: str = "doc_id", text_col: str = "text", keyed: bool = False) -> DataFrame:
    """(block, doc_id, text), null text read as empty; rows with a null id are spread by their text. keyed: with row_keys k1 and k2."""
    text = F.coalesce(F.col(text_col), F.lit(""))
    key = F.pmod(F.xxhash64(F.col(id_col), text), F.lit(blocks)).cast("int")
    more = [k.alias(n) for k, n in zip(row_keys(id_col, text_col), ("k1", "k2"))] if keyed else []
    return spread_blocks(docs.select(key.alias("block"), F.col(id_col).cast("long").alias("doc_id"), text.alias("text"), *more), blocks)


def row_numbers(table: pa.Table) -> pa.Array:
    """A number for each row of a block, unlike any other block's."""
    return pa.array((table["block"][0].as_py() << 32) + np.arange(table.num_rows), pa.int64())


def keep_rows(docs: DataFrame, rows: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the rows that `rows` (k1, k2, kept) marks as not kept; it needs no entry for rows that surely stay.

    Rows are told apart by row_keys, never by id alone. Of rows that agree in id and text and are kept as well as
    not, one stays.
    """
    keys = materialise(rows.groupBy("k1", "k2").agg(F.max("kept").alias("kept"), F.count(F.lit(1)).alias("n")).where(~F.col("kept") | (F.col("n") > 1)), "gone")
    k1, k2 = row_keys(id_col, text_col)
    out = docs.withColumns({"__k1": k1, "__k2": k2})
    on = lambda df: small(df.select(F.col("k1").alias("__k1"), F.col("k2").alias("__k2")))
    twins = keys.where("kept")
    stay = out.join(on(keys.where("NOT kept")), ["__k1", "__k2"], "left_anti")
    if not twins.isEmpty():
        stay = stay.join(on(twins), ["__k1", "__k2"], "left_anti").unionByName(stay.join(on(twins), ["__k1", "__k2"], "left_semi").dropDuplicates(["__k1", "__k2"]))
    return stay.select(*(F.col(f"`{c}`") for c in docs.columns))


def texts_of(table: pa.Table, column: str = "text") -> list[bytes]:
    """Texts as bytes; a binary column holds those that squeezed() has made."""
    found = table.column(column)
    if pa.types.is_binary(found.type):
        unzip = zstandard.ZstdDecompressor().decompress
        return [unzip(x) for x in found.to_pylist()]
    return found.cast(pa.binary()).to_pylist()


def squeezed(df: DataFrame, column: str = "text") -> DataFrame:
    """df with its text column compressed, each text for itself, so that the exchange of texts is smaller."""
    at = df.columns.index(column)
    fields = ", ".join(f"`{f.name}` {'binary' if f.name == column else f.dataType.simpleString()}" for f in df.schema)

    def run(batches):
        zip_ = zstandard.ZstdCompressor(level=3).compress
        for batch in batches:
            made = pa.array([zip_(x) for x in batch.column(at).cast(pa.binary()).to_pylist()], pa.binary())
            yield batch.set_column(at, column, made)

    return df.mapInArrow(lean(run), fields)


def pack(*arrays) -> bytes:
    """Arrays (or bytes) to one compressed blob; unpack gives them back."""
    parts, head = [], []
    for a in arrays:
        a = np.frombuffer(a, np.uint8) if isinstance(a, (bytes, bytearray)) else np.ascontiguousarray(a)
        head.append(f"{a.dtype.str}:{a.size}")
        parts.append(a.tobytes() if a.itemsize == 1 else a.view(np.uint8).reshape(-1, a.itemsize).T.tobytes())  # first bytes, second bytes ...
    raw = b"".join([",".join(head).encode(), b"\n", *parts])
    return zstandard.compress(raw, 1) if len(raw) > 200 else raw


def unpack(blob: bytes) -> list[np.ndarray]:
    raw = zstandard.decompress(blob) if blob[:4] == zstandard.FRAME_HEADER else blob
    cut = raw.index(b"\n")
    out, at = [], cut + 1
    for x in raw[:cut].decode().split(","):
        kind, n = x.split(":")
        width = np.dtype(kind).itemsize
        flat = np.frombuffer(raw, np.uint8, int(n) * width, at)
        out.append(flat.view(kind) if width == 1 else np.ascontiguousarray(flat.reshape(width, -1).T).view(kind).ravel())
        at += int(n) * width
    return out


def small(df: DataFrame, most: int = 100_000) -> DataFrame:
    """Broadcast df after counting that it has at most `most` (narrow) rows; else leave the join to the planner."""
    return F.broadcast(df) if df.count() <= most else df


def blobs(block: int, made: dict[int, bytes]) -> pa.Table:
    keys = sorted(made)
    return pa.table({"block": pa.array([block] * len(keys), pa.int32()), "bucket": pa.array(keys, pa.int32()), "body": pa.array([made[k] for k in keys], pa.binary())})


def replies(bucket: int, made: list[tuple[int, bytes]]) -> pa.Table:
    return pa.table({"block": pa.array([b for b, _ in made], pa.int32()), "bucket": pa.array([bucket] * len(made), pa.int32()), "body": pa.array([x for _, x in made], pa.binary())})


def sent(table: pa.Table) -> list[tuple[int, int, bytes]]:
    """(block, bucket, body) in a fixed order, so that a retried task answers alike."""
    return sorted(zip(table["block"].to_pylist(), table["bucket"].to_pylist(), table["body"].to_pylist()))


def ask(docs: DataFrame, first, owner) -> DataFrame:
    """Blocks -> owners -> replies; `first(table)` and `owner(table)` return BLOB tables."""
    return docs.groupBy("block").applyInArrow(lean_group(first), BLOB).groupBy("bucket").applyInArrow(lean_group(owner), BLOB)


def answer(docs: DataFrame, back: DataFrame, last, schema: str) -> DataFrame:
    """`last(docs table, replies table)` for every block; the docs exchange is the one that ask() used."""
    return docs.groupBy("block").cogroup(back.groupBy("block")).applyInArrow(lean_pair(last), schema)


def mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> np.uint64(31))) * np.uint64(0x7FB5D329728EA185)
    x = (x ^ (x >> np.uint64(27))) * np.uint64(0x81DADEF4BC2DD44D)
    return x ^ (x >> np.uint64(33))


def range_owner(keys: np.ndarray, owners: int) -> np.ndarray:
    """Owner of each 64-bit key; sorted keys have sorted owners."""
    return (((keys >> np.uint64(32)) * np.uint64(owners)) >> np.uint64(32)).astype(np.int64)


def in_order(table: pa.Table) -> list[tuple]:
    """(doc_id, text bytes) of a block in an order that does not depend on the shuffle."""
    return sorted(zip(table["doc_id"].to_pylist(), texts_of(table)), key=lambda r: (r[0] is None, r[0] or 0, r[1]))
