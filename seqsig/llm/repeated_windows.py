"""Removal of repeated byte windows by a depth-limited radix sort of suffixes.

A byte goes when it lies in a `width`-byte string that also starts anywhere else.
Suffixes need ordering through their first `width` bytes only, and only where
they can tie. The first most-significant-digit pass runs over one digit a window:
its anchor, the least-hashed half-width string in it, which equal windows share
at the same offset. Anchors found once in the whole corpus leave the sort; there
is about one anchor for every width/4 bytes, so this pass is cheap to exchange.
Windows of the other anchors go, as short stretches of text, to the anchors'
owners, which sort them through their remaining digits (the two halves of the
window by 64-bit hashes) and drop groups of one after each pass. The groups left
are compared byte by byte; where hashes have tied different windows, the group is
sorted again by all its bytes. Equal stretches travel once a block, so a passage
that a third of all documents hold costs one stretch a block.

An anchor that very many blocks hold may stand in different surroundings each
time, and its owner would get them all. The windows of such hot anchors go
through their next pass by two 64-bit hashes of the whole window instead, spread
over all owners by the hash; there 128 bits that agree count as equal.

Texts are bytes in UTF-8, null is empty, matches never cross documents, texts
shorter than the width are left alone, and very long texts are cut into
overlapping pieces that hold every window once. Repeated rows repeat each other,
whatever their ids; ties need no order. An empty table gives an empty result;
other columns, whatever their names, are ignored.
"""

from __future__ import annotations

import hashlib
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame

from . import common as C
from .exact_dedup import golomb_decode, post

BASE = 0x5851F42D4C957F2D | 1
LOW = np.uint64((1 << 24) - 1)
CHUNK = 1 << 20
PIECE = 8 << 20
RESULT = "doc_id long, n_bytes long, n_removed long, n_spans long, kept_sha256 string"


@lru_cache(1)
def _byte_codes() -> np.ndarray:
    return C.mix(np.arange(1, 257, dtype=np.uint64) * np.uint64(0x9E3779B97F4A7C15))


_POWERS: list[np.ndarray] = [np.ones(1, np.uint64), np.ones(1, np.uint64)]


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse; kept up to a chunk's length, a longer run's are made for it alone."""
    if len(_POWERS[0]) >= n:
        return _POWERS[0][:n], _POWERS[1][:n]
    made = []
    for b in (BASE, pow(BASE, -1, 1 << 64)):
        step = np.full(n, b, np.uint64)
        step[0] = 1
        made.append(np.cumprod(step, dtype=np.uint64))
    if n <= 2 * CHUNK:
        _POWERS[:] = made
    return made[0], made[1]


def prefix_sums(a: np.ndarray) -> np.ndarray:
    out = np.zeros(len(a) + 1, np.uint64)
    np.cumsum(_byte_codes()[a] * _powers(len(a))[0], dtype=np.uint64, out=out[1:])
    return out


def hashes(sums: np.ndarray, at: np.ndarray | slice, size: int) -> np.ndarray:
    """Position-free hash of the `size` bytes from each place."""
    n = len(sums) - size
    inverse = _powers(len(sums))[1]
    if isinstance(at, slice):
        return C.mix((sums[size:] - sums[:n]) * inverse[:n])
    return C.mix((sums[at + size] - sums[at]) * inverse[at])


def sliding_min(x: np.ndarray, w: int) -> np.ndarray:
    n = len(x)
    rows = -(-n // w)
    y = np.full(rows * w, np.iinfo(np.uint64).max, np.uint64)
    y[:n] = x
    y = y.reshape(rows, w)
    ahead = np.minimum.accumulate(y, axis=1).ravel()
    back = np.minimum.accumulate(y[:, ::-1], axis=1)[:, ::-1].ravel()
    return np.minimum(back[: n - w + 1], ahead[w - 1 : n])


def anchors(a: np.ndarray, begin: np.ndarray, end: np.ndarray, width: int):
    """Of a chunk of pieces: anchor hash, first window, number of windows (consecutive) of every anchor place."""
    half = width // 2
    size = np.maximum(0, end - begin - width + 1)
    if not size.sum():
        return (np.zeros(0, np.uint64), *[np.zeros(0, np.int64)] * 2)
    h = hashes(prefix_sums(a), slice(None), half)
    least = sliding_min((h & ~LOW) | np.arange(len(h), dtype=np.uint64), width - half + 1)
    p = np.repeat(begin - np.cumsum(size) + size, size) + np.arange(size.sum())
    q = (least[p] & LOW).astype(np.int64)
    first = np.flatnonzero(np.r_[True, q[1:] != q[:-1]])
    return C.mix(h[q[first]]), p[first], np.diff(np.r_[first, len(q)])  # mixed: least hashes are all small, owners take ranges


def block_anchors(texts: list[bytes], width: int):
    """Anchors of a block; windows are numbered along the concatenated texts."""
    pieces, base = [], 0
    for t in texts:
        for at in range(0, max(1, len(t) - width + 1), PIECE):
            pieces.append((base + at, t[at : at + PIECE + width - 1] if len(t) > PIECE else t))
        base += len(t)
    out, chunk, held = [], [], 0
    for i, piece in enumerate(pieces):
        chunk.append(piece)
        held += len(piece[1])
        if held >= CHUNK or i + 1 == len(pieces):
            sizes = np.array([len(t) for _, t in chunk])
            begin = np.cumsum(sizes) - sizes
            a = np.frombuffer(b"".join(t for _, t in chunk), np.uint8)
            h, p, n = anchors(a, begin, begin + sizes, width)
            owner = np.searchsorted(begin + sizes, p, "right")
            out.append((h, p + (np.array([g for g, _ in chunk]) - begin)[owner] if len(p) else p, n))
            chunk, held = [], 0
    return [np.concatenate(x) for x in zip(*out)] if out else [np.zeros(0, np.uint64), *[np.zeros(0, np.int64)] * 2]


def spread(start: np.ndarray, size: np.ndarray) -> np.ndarray:
    """start[0], start[0]+1, ... size[0] of them, then the next."""
    return np.repeat(start - (np.cumsum(size) - size), size) + np.arange(size.sum())


def digit_passes(label: np.ndarray, digits) -> tuple[np.ndarray, np.ndarray]:
    """Refine equal labels digit by digit; groups of one leave after each pass. (places, labels) of what stays tied."""
    alive = np.arange(len(label))
    for digit in [None, *digits]:
        key = label if digit is None else C.mix(label * np.uint64(0x9FB21C651E98DF25) + digit(alive))
        _, at, count = np.unique(key, return_inverse=True, return_counts=True)
        stays = count[at] > 1
        alive, label = alive[stays], key[stays]
    return alive, label


def truly_tied(a: np.ndarray, at: np.ndarray, label: np.ndarray, width: int) -> np.ndarray:
    """Which windows (bytes a[at : at + width]) of equal labels have an equal one, by their bytes."""
    if not len(at):
        return np.zeros(0, bool)
    order = np.argsort(label, kind="stable")
    new = np.r_[True, label[order][1:] != label[order][:-1]]
    group = np.cumsum(new) - 1
    w, head = at[order], at[order][np.flatnonzero(new)][group]
    same = np.ones(len(w), bool)
    if width >= 8:
        word = np.zeros(len(a) - 7, np.uint64)
        for i in range(8):
            word |= a[i : len(a) - 7 + i].astype(np.uint64) << np.uint64(8 * i)
        for k in sorted({*range(0, width - 7, 8), width - 8}):
            same &= word[w + k] == word[head + k]
    else:
        for k in range(width):
            same &= a[w + k] == a[head + k]
    tied = np.ones(len(w), bool)
    mixed = np.isin(group, group[~same])
    if mixed.any():  # hashes that collide: all bytes decide
        seen: dict[tuple[int, bytes], list[int]] = {}
        for i in np.flatnonzero(mixed).tolist():
            seen.setdefault((int(group[i]), a[w[i] : w[i] + width].tobytes()), []).append(i)
        tied[[x[0] for x in seen.values() if len(x) == 1]] = False
    out = np.zeros(len(at), bool)
    out[order] = tied
    return out


def mark(table: pa.Table, hot: int) -> pa.Table:
    """An anchor owner's two bitmaps: which anchors are held more than once anywhere, and which by more than `hot` blocks."""
    got, bucket = [], 0
    for block, bucket, body in C.sent(table):
        size = int(np.frombuffer(body, np.int64, 1)[0])
        keys = golomb_decode(body[8 : 8 + size])
        got.append((block, keys, np.unpackbits(np.frombuffer(body, np.uint8, offset=8 + size), count=len(keys))))
    _, at, count = np.unique(np.concatenate([k for _, k, _ in got]), return_inverse=True, return_counts=True)
    dup = (count[at] > 1) | (np.bincount(at, np.concatenate([m for *_, m in got])) > 0)[at]
    cut = np.cumsum([0, *(len(k) for _, k, _ in got)])
    return C.replies(bucket, [(b, np.packbits(np.r_[dup[i:j], (count > hot)[at[i:j]]]).tobytes()) for (b, *_), i, j in zip(got, cut, cut[1:])])


def marked(keys: np.ndarray, back: pa.Table, owners: int) -> np.ndarray:
    """The two bitmaps for the keys that post() sent."""
    to = C.range_owner(keys, owners)
    flag = np.zeros((2, len(keys)), bool)
    for _, bucket, body in C.sent(back):
        i, j = np.searchsorted(to, [bucket, bucket + 1])
        flag[:, i:j] = np.unpackbits(np.frombuffer(body, np.uint8), count=2 * (j - i)).reshape(2, -1)
    return flag


def hot_windows(whole: bytes, p: np.ndarray, n: np.ndarray, width: int, owners: int) -> dict[int, bytes]:
    """For each owner of a range of hashes: distinct windows by two hashes, and the places of each."""
    if not len(p):
        return {}
    sums, at, half = prefix_sums(np.frombuffer(whole, np.uint8)), spread(p, n), width // 2
    h = hashes(sums, at, width)
    other = C.mix(hashes(sums, at, half) * np.uint64(0x9FB21C651E98DF25) + hashes(sums, at + half, width - half))
    order = np.lexsort((at, other, h))
    h, other, at = h[order], other[order], at[order]
    new = np.r_[True, (h[1:] != h[:-1]) | (other[1:] != other[:-1])]
    which = np.cumsum(new) - 1
    to = C.range_owner(h, owners)
    made = {}
    for o in np.unique(to):
        i, j = np.searchsorted(to, [o, o + 1])
        first = np.flatnonzero(new[i:j]) + i
        made[int(o)] = C.pack(h[first], other[first], (which[i:j] - which[i]).astype(np.int32), at[i:j].astype(np.int64))
    return made


def hot_tied(table: pa.Table) -> pa.Table:
    """The places of the windows that some block holds again, or one block twice."""
    got = [(block, bucket, *C.unpack(body)) for block, bucket, body in C.sent(table)]
    h, other = (np.concatenate([x[i] for x in got]) for i in (2, 3))
    many = np.concatenate([np.bincount(x[4], minlength=len(x[2])) > 1 for x in got])
    order = np.lexsort((other, h))
    new = np.r_[True, (h[order][1:] != h[order][:-1]) | (other[order][1:] != other[order][:-1])]
    group = np.cumsum(new) - 1
    tied = np.zeros(len(h), bool)
    tied[order] = np.bincount(group)[group] > 1
    tied |= many
    out, seen = [], 0
    for block, bucket, mine, _, which, places in got:
        start = np.sort(places[tied[seen : seen + len(mine)][which]])
        out.append((block, C.pack(start, np.ones(len(start), np.int32))))
        seen += len(mine)
    return C.replies(got[0][1], out)


def repeated_spans(docs: DataFrame, last, schema: str, width: int = 200, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 4 << 20, hot: int = 128) -> DataFrame:
    """`last(doc_ids, texts, removed)` for each block; removed: list of boolean masks over the texts' bytes.

    hot: anchors in more blocks than that are sorted by whole windows.
    """
    blocks = C.block_count(docs, block_bytes)
    owners = blocks
    sorters = 4 * blocks  # a sorter holds all windows of its anchors as numbers, some ten times their bytes
    base = C.dealt(docs, blocks, id_col, text_col)

    def first(table: pa.Table) -> pa.Table:
        h, _, _ = block_anchors([t for _, t in C.in_order(table)], width)
        keys, n = np.unique(h, return_counts=True)
        return post(table["block"][0].as_py(), keys, n > 1, owners)

    def stretches(table: pa.Table, back: pa.Table) -> pa.Table:
        if not table.num_rows:
            return C.blobs(0, {})
        texts = [t for _, t in C.in_order(table)]
        h, p, n = block_anchors(texts, width)
        keys, at = np.unique(h, return_inverse=True)
        tied, often = marked(keys, back, owners)[:, at]
        whole = b"".join(texts)
        made = {sorters + o: body for o, body in hot_windows(whole, p[often], n[often], width, owners).items()}
        h, p, n = (x[tied & ~often] for x in (h, p, n))
        to = C.range_owner(h, sorters)
        for o in np.unique(to):
            pick = np.flatnonzero(to == o)
            known: dict[bytes, int] = {}
            which = np.array([known.setdefault(whole[a : a + k + width - 1], len(known)) for a, k in zip(p[pick].tolist(), n[pick].tolist())], np.int64)
            sizes = np.array([len(x) for x in known], np.int32)
            made[int(o)] = C.pack(sizes, b"".join(known), which.astype(np.int32), p[pick].astype(np.int64))
        return C.blobs(table["block"][0].as_py(), made)

    def owner(table: pa.Table) -> pa.Table:
        if table["bucket"][0].as_py() >= sorters:
            return hot_tied(table)
        own, texts, sizes, many = [], [], [], []
        for block, bucket, body in C.sent(table):
            size, text, which, places = C.unpack(body)
            own.append((block, len(size), which, places))
            texts.append(text)
            sizes.append(size.astype(np.int64))
            many.append(np.bincount(which, minlength=len(size)) > 1)
        size, several = np.concatenate(sizes), np.concatenate(many)
        begin, count = np.cumsum(size) - size, size - width + 1
        a = np.concatenate(texts)
        sums = prefix_sums(a)
        at = spread(begin, count)
        half = width // 2
        tied = np.zeros(len(at), bool)
        alive, label = digit_passes(hashes(sums, at, half), [lambda alive: hashes(sums, at[alive] + half, width - half)])
        tied[alive] = truly_tied(a, at[alive], label, width)
        tied |= np.repeat(several, count)
        # runs of repeated windows within each stretch
        edge = np.cumsum(count) - count
        rise = tied & ~np.r_[False, tied[:-1]]
        rise[edge] = tied[edge]
        fall = tied & ~np.r_[tied[1:], False]
        fall[edge + count - 1] = tied[edge + count - 1]
        a, b = np.flatnonzero(rise), np.flatnonzero(fall)
        stretch = np.searchsorted(edge, a, "right") - 1
        a, length = a - edge[stretch], b - a + 1
        out, seen = [], 0
        for block, k, which, places in own:
            lo, hi = np.searchsorted(stretch, [seen, seen + k])
            first_run = np.searchsorted(stretch[lo:hi], np.arange(k) + seen)
            runs = np.searchsorted(stretch[lo:hi], np.arange(k) + seen, "right") - first_run
            pick = spread(first_run[which], runs[which]) + lo
            out.append((block, C.pack(np.repeat(places, runs[which]) + a[pick], length[pick].astype(np.int32))))
            seen += k
        return C.replies(bucket, out)

    def finish(table: pa.Table, back: pa.Table) -> pa.Table:
        rows = C.in_order(table)
        sizes = np.array([len(t) for _, t in rows], np.int64)
        delta = np.zeros(int(sizes.sum()) + 1, np.int32)
        for _, _, body in C.sent(back):
            start, length = C.unpack(body)
            np.add.at(delta, start, 1)
            np.add.at(delta, start + length + width - 1, -1)
        gone = np.cumsum(delta[:-1]) > 0
        cut = np.cumsum(sizes)
        return last([d for d, _ in rows], [t for _, t in rows], [gone[b - n : b] for b, n in zip(cut, sizes)])

    tied = C.ask(base, first, lambda table: mark(table, hot))
    sent = C.answer(base, tied, stretches, C.BLOB)
    return C.answer(base, sent.groupBy("bucket").applyInArrow(C.lean_group(owner), C.BLOB), finish, schema)


def _digests(ids: list, texts: list[bytes], removed: list[np.ndarray]) -> pa.Table:
    spans = [int((m & ~np.r_[False, m[:-1]]).sum()) if len(m) else 0 for m in removed]
    kept = [hashlib.sha256(np.frombuffer(t, np.uint8)[~m].tobytes() if s else t).hexdigest() for t, m, s in zip(texts, removed, spans)]
    return pa.table({"doc_id": pa.array(ids, pa.int64()), "n_bytes": pa.array([len(t) for t in texts], pa.int64()), "n_removed": pa.array([int(m.sum()) for m in removed], pa.int64()), "n_spans": pa.array(spans, pa.int64()), "kept_sha256": pa.array(kept, pa.string())})


def _texts(ids: list, texts: list[bytes], removed: list[np.ndarray]) -> pa.Table:
    kept = [np.frombuffer(t, np.uint8)[~m].tobytes() for t, m in zip(texts, removed)]
    spans = [np.flatnonzero(np.diff(np.r_[False, m, False])).reshape(-1, 2).tolist() for m in removed]
    return pa.table({"doc_id": pa.array(ids, pa.int64()), "kept": pa.array(kept, pa.binary()), "spans": pa.array(spans, pa.list_(pa.list_(pa.int64())))})


def remove_repeats(docs: DataFrame, width: int = 200, **options) -> DataFrame:
    """doc_id, kept (remaining bytes), spans (removed [start, stop) pairs)."""
    return repeated_spans(docs, _texts, "doc_id long, kept binary, spans array<array<long>>", width, **options)


def repeat_digests(docs: DataFrame, width: int = 200, **options) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, kept_sha256."""
    return repeated_spans(docs, _digests, RESULT, width, **options)
