"""Exact dedup by a Golomb-coded fingerprint exchange.

Each block of rows sends the sorted 64-bit fingerprints of its normalised texts
to range owners as Golomb-Rice coded gaps, and gets one bitmap back: which of
them occur more than once anywhere. Only those suspects' texts are shuffled, and
grouped by their bytes, so a fingerprint collision never merges two texts.

Null text counts as empty, so all null and empty texts form one group. A null
doc_id never wins against another; in a group of null ids alone each row is
marked as kept, and keep_one() keeps one of them. Repeated rows count each; ties
of the smallest doc_id are all marked as kept, and keep_one() keeps one. Ids may
repeat with different texts: rows are told apart by id and text. Very long texts
are hashed whole. An empty table gives an empty result; other columns, whatever
their names, are ignored, and carried along by keep_one().
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from . import common as C

RUNS = re.compile(rb"[\x20\x09-\x0D]+")
ROW = "row long, k1 long, k2 long, doc_id long, fp long, sha string, suspect string"


def golomb_encode(values: np.ndarray) -> bytes:
    """Sorted unsigned values as Rice-coded gaps: quotients in unary, remainders in k bits."""
    gaps = np.diff(np.r_[np.uint64(0), values.astype(np.uint64)])
    k = max(0, int(np.log2(max(1.0, float(gaps.astype(np.float64).mean()) * 0.69)))) if len(gaps) else 0
    q = (gaps >> np.uint64(k)).astype(np.int64)
    unary = np.zeros(int(q.sum()) + len(q), np.uint8)
    unary[np.cumsum(q + 1) - 1] = 1
    low = gaps & np.uint64((1 << k) - 1)
    bits = ((low[:, None] >> np.arange(k - 1, -1, -1, dtype=np.uint64)) & np.uint64(1)).astype(np.uint8)
    body = np.packbits(np.r_[unary, bits.ravel()])
    return np.array([len(gaps), k, len(unary)], np.int64).tobytes() + body.tobytes()


def golomb_decode(data: bytes) -> np.ndarray:
    n, k, ones = np.frombuffer(data, np.int64, 3)
    bits = np.unpackbits(np.frombuffer(data, np.uint8, offset=24), count=int(ones + n * k))
    q = np.diff(np.r_[-1, np.flatnonzero(bits[:ones])]) - 1
    low = np.zeros(n, np.uint64)
    for col in bits[ones:].reshape(int(n), int(k)).T:
        low = (low << np.uint64(1)) | col
    return np.cumsum((q.astype(np.uint64) << np.uint64(k)) | low, dtype=np.uint64)


def normalised(text: bytes) -> bytes:
    return RUNS.sub(b" ", text)


def post(block: int, keys: np.ndarray, many: np.ndarray, owners: int) -> pa.Table:
    """A block's sorted distinct keys, Golomb-coded, and whether it holds each more than once."""
    to = C.range_owner(keys, owners)
    cut = np.searchsorted(to, np.arange(owners + 1))
    made = {}
    for b, (i, j) in enumerate(zip(cut, cut[1:])):
        if j > i:
            coded = golomb_encode(keys[i:j])
            made[b] = np.int64(len(coded)).tobytes() + coded + np.packbits(many[i:j]).tobytes()
    return C.blobs(block, made)


def mark(table: pa.Table) -> pa.Table:
    """An owner's bitmaps: which keys are held more than once anywhere."""
    parts, own = [], []
    for block, bucket, body in C.sent(table):
        size = int(np.frombuffer(body, np.int64, 1)[0])
        keys = golomb_decode(body[8 : 8 + size])
        own.append((block, len(keys)))
        parts.append((keys, np.unpackbits(np.frombuffer(body, np.uint8, offset=8 + size), count=len(keys))))
    keys, many = (np.concatenate(x) for x in zip(*parts))
    _, at, count = np.unique(keys, return_inverse=True, return_counts=True)
    dup = (count[at] > 1) | (np.bincount(at, many) > 0)[at]
    cut = np.cumsum([0, *(n for _, n in own)])
    return C.replies(bucket, [(block, np.packbits(dup[i:j]).tobytes()) for (block, _), i, j in zip(own, cut, cut[1:])])


def marked(keys: np.ndarray, back: pa.Table, owners: int) -> np.ndarray:
    """The bitmaps' answer for the keys that post() sent."""
    to = C.range_owner(keys, owners)
    flag = np.zeros(len(keys), bool)
    for _, bucket, body in C.sent(back):
        i, j = np.searchsorted(to, [bucket, bucket + 1])
        flag[i:j] = np.unpackbits(np.frombuffer(body, np.uint8), count=j - i)
    return flag


def _fingerprints(table: pa.Table) -> tuple[list[bytes], np.ndarray]:
    texts = [normalised(t) for t in C.texts_of(table)]
    return texts, np.fromiter((xxhash.xxh3_64_intdigest(t) for t in texts), np.uint64, len(texts))


def _rows(docs: DataFrame, id_col: str, text_col: str, block_bytes: int) -> DataFrame:
    """ROW for every row of docs; `suspect` is the normalised text where its fingerprint is held more than once."""
    blocks = C.block_count(docs, block_bytes)
    owners = blocks
    base = C.dealt(docs, blocks, id_col, text_col, keyed=True)

    def first(table: pa.Table) -> pa.Table:
        keys, n = np.unique(_fingerprints(table)[1], return_counts=True)
        return post(table["block"][0].as_py(), keys, n > 1, owners)

    def last(table: pa.Table, back: pa.Table) -> pa.Table:
        texts, fps = _fingerprints(table)
        keys, at = np.unique(fps, return_inverse=True)
        suspect = marked(keys, back, owners)[at]
        return pa.table({
            "row": C.row_numbers(table), "k1": table["k1"], "k2": table["k2"], "doc_id": table["doc_id"], "fp": pa.array(fps.view(np.int64)),
            "sha": pa.array([hashlib.sha256(t).hexdigest() for t in texts], pa.string()),
            "suspect": pa.array([t.decode() if s else None for t, s in zip(texts, suspect)], pa.string()),
        })

    return C.materialise(C.answer(base, C.ask(base, first, mark), last, ROW), "exact")


def _verified(rows: DataFrame) -> DataFrame:
    """(fp, sha, keep_id, keep_row, group_size) of the suspects' groups, by the bytes of their texts."""
    best = F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")
    out = rows.where(F.col("suspect").isNotNull()).groupBy("fp", "sha", "suspect").agg(F.min("doc_id").alias("keep_id"), F.min_by("row", best).alias("keep_row"), F.count(F.lit(1)).alias("group_size"))
    return out.drop("suspect")


def exact_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 8 << 20) -> DataFrame:
    """One row per row of docs: doc_id, keep_id, group_size, kept, text_sha256.

    Rows that share the smallest doc_id of a group are all marked as kept: here they cannot be told apart.
    """
    rows = _rows(docs, id_col, text_col, block_bytes)
    verified = _verified(rows).drop("keep_row")
    many = rows.where(F.col("suspect").isNotNull()).select("doc_id", "fp", "sha").join(verified, ["fp", "sha"])
    alone = rows.where(F.col("suspect").isNull()).select("fp", "sha", "doc_id", F.col("doc_id").alias("keep_id"), F.lit(1).cast("long").alias("group_size"))
    return many.select(alone.columns).union(alone).select("doc_id", "keep_id", "group_size", F.col("doc_id").eqNullSafe(F.col("keep_id")).alias("kept"), F.col("sha").alias("text_sha256"))


def keep_one(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 8 << 20) -> DataFrame:
    """The rows of docs that stay, all columns with them: one row of each group of equal texts, of the least doc_id (null last)."""
    rows = _rows(docs, id_col, text_col, block_bytes)
    groups = _verified(rows).where("group_size > 1").select("fp", "sha", "keep_row")
    held = rows.where(F.col("suspect").isNotNull()).select("row", "k1", "k2", "fp", "sha").join(groups, ["fp", "sha"])
    return C.keep_rows(docs, held.select("k1", "k2", (F.col("row") == F.col("keep_row")).alias("kept")), id_col, text_col)
