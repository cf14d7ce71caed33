"""Segment and sub-sequence distances: numpy kernels over blocks of pairs, and a Catalyst form as oracle.

Local cost |x - y|. Integer input gives integer results, so ties are exact.
"""

from __future__ import annotations

from collections.abc import Callable

import numpy as np
from pyspark.sql import Column, functions as F

FAR = np.int32(1 << 28)


def _kind(*arrays: np.ndarray, steps: int) -> type:
    """The smallest type that holds the cost of `steps` aligned pairs and FAR's stand-in beside it: most lines of pitches fit 16 bits."""
    if any(x.dtype.kind == "f" for x in arrays):
        return np.float64
    ends = [int(f(x)) for x in arrays if x.size for f in (np.min, np.max)]
    most = (max(ends) - min(ends) if ends else 0) * (steps + 1) + max(map(abs, ends), default=0)
    return np.int16 if most < 1 << 14 else np.int32 if most < 1 << 28 else np.int64


def _far(kind: type):
    """Stands for FAR in this type: above every distance, and small enough to add costs to."""
    return (1 << 14) if kind is np.int16 else 1e300 if kind is np.float64 else FAR if kind is np.int32 else 1 << 60


def warp_table(x, y, shape: tuple[int, ...], kind: type, band: int | None = None) -> np.ndarray:
    """Time-warping distances of sequences that lie across arrays: x[i] and y[j] hold beat i of one side and beat j of the other, and go together to `shape`.

    The table is filled cell by cell, every pair at once, in buffers that are used again.
    """
    if not len(x) or not len(y):
        return np.full(shape, 0 if len(x) == len(y) else FAR, np.int64)
    free, row, cost = [np.empty(shape, kind) for _ in range(len(y) + 2)], [None] * len(y), np.empty(shape, kind)
    for i, a in enumerate(x):
        diagonal = None
        for j, b in enumerate(y):
            above, new = row[j], free.pop()
            if band is not None and abs(i - j) > band:
                new.fill(_far(kind))
            else:
                np.abs(np.subtract(a, b, out=cost), out=cost)
                if i == 0:
                    np.add(cost, row[j - 1] if j else 0, out=new)
                elif j == 0:
                    np.add(above, cost, out=new)
                else:
                    np.minimum(above, row[j - 1], out=new)
                    np.minimum(new, diagonal, out=new)
                    np.add(new, cost, out=new)
            row[j] = new
            if diagonal is not None:
                free.append(diagonal)
            diagonal = above
        if diagonal is not None:
            free.append(diagonal)
    return row[-1]


def warp_blocks(a: np.ndarray, b: np.ndarray, band: int | None = None):
    """(rows, columns, distances): every row of a (n x W) against every row of b (D x V), in blocks that fit the caches; distances lie columns x rows."""
    kind = _kind(a, b, steps=a.shape[1] + b.shape[1])
    x, y = np.ascontiguousarray(a.T.astype(kind)), np.ascontiguousarray(b.T.astype(kind))[:, :, None]
    for at in range(0, len(a), 4096):
        own = x[:, at : at + 4096]
        some = max(1, 32_768 // own.shape[1])
        for k in range(0, len(b), some):
            other = y[:, k : k + some]
            yield slice(at, at + own.shape[1]), slice(k, k + other.shape[1]), warp_table(own, other, (other.shape[1], own.shape[1]), kind, band)


def warp_matrix(a: np.ndarray, b: np.ndarray, band: int | None = None) -> np.ndarray:
    """Time-warping distances of every row of a (n x W) to every row of b (D x V)."""
    kind = _kind(a, b, steps=a.shape[1] + b.shape[1])
    out = np.empty((len(a), len(b)), np.int32 if kind is np.int16 else kind)
    for rows, columns, d in warp_blocks(a, b, band):
        out[rows, columns] = d.T
    if band is not None and kind is np.int16:
        out[out >= _far(kind)] = FAR
    return out


def warp_own(segs: np.ndarray, table: np.ndarray, of: np.ndarray):
    """(rows, distances): row i of segs (n x W) against the K rows of table[of[i]] (D x K x V); distances lie K x rows."""
    kind = _kind(segs, table, steps=segs.shape[1] + table.shape[2])
    x, y = np.ascontiguousarray(segs.T.astype(kind)), np.ascontiguousarray(np.moveaxis(table, 0, 2).swapaxes(0, 1).astype(kind))  # V x K x D
    some = max(1, 32_768 // max(1, table.shape[1]))
    for at in range(0, len(segs), some):
        rows = slice(at, min(len(segs), at + some))
        other = np.take(y, of[rows], axis=2)  # lies row by row; an index in the last place would not
        yield rows, warp_table(x[:, rows], other, other.shape[1:], kind)


def warp_pair(a, b) -> float:
    """Plain recursion over two sequences; both empty 0, one empty infinite."""
    if not len(a) or not len(b):
        return 0 if len(a) == len(b) else float("inf")
    row = [0.0] * len(b)
    for i, x in enumerate(a):
        previous, row = row, []
        for j, y in enumerate(b):
            if i == 0:
                best = row[j - 1] if j else 0
            else:
                best = min([previous[j], *([row[j - 1], previous[j - 1]] if j else [])])
            row.append(best + abs(x - y))
    return row[-1]


def euclid_matrix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Squared distances (the order is that of the distances)."""
    a, b = a.astype(np.float64), b.astype(np.float64)
    out = (a * a).sum(1)[:, None] - 2 * a @ b.T + (b * b).sum(1)[None, :]
    return np.maximum(np.round(out, 6), 0)


def manhattan_matrix(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    out = np.zeros((len(a), len(b)), np.result_type(a, b, np.int32))
    for i in range(a.shape[1]):
        out += np.abs(a[:, i : i + 1] - b[None, :, i])
    return out


def lower_bounds(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Valid under unconstrained warping: both ends align, and every value aligns with some value in the other's range."""
    ends = np.abs(a[:, :1] - b[None, :, 0]) + (np.abs(a[:, -1:] - b[None, :, -1]) if a.shape[1] > 1 or b.shape[1] > 1 else 0)
    low, high = b.min(1), b.max(1)
    out = np.zeros((len(a), len(b)), ends.dtype)
    for i in range(a.shape[1]):
        x = a[:, i : i + 1]
        out += np.maximum(0, x - high[None, :]) + np.maximum(0, low[None, :] - x)
    return np.maximum(ends, out)


MATRIX: dict[str, Callable[[np.ndarray, np.ndarray], np.ndarray]] = {"warp": warp_matrix, "euclid": euclid_matrix, "manhattan": manhattan_matrix}


def matrix_of(distance) -> Callable[[np.ndarray, np.ndarray], np.ndarray]:
    """A registered name, or any function of two blocks of segments to a distance matrix."""
    return distance if callable(distance) else MATRIX[distance]


def row_keys(columns: list[np.ndarray]) -> np.ndarray | None:
    """A number for each row of the integer columns, equal where the rows are; None for values that are too far apart."""
    if columns[0].dtype.kind not in "iu" or not columns[0].size:
        return None
    low = min(int(c.min()) for c in columns)
    span, size, key = max(int(c.max()) for c in columns) - low + 1, 1, None
    if span >= 1 << 31 or len(columns[0]) >= 1 << 31:
        return None
    for c in columns:
        c = c.astype(np.int64) - low
        if key is not None and size * span >= 1 << 62:  # from here on with the ranks of what was seen
            key = np.unique(key, return_inverse=True)[1]
            size = int(key.max()) + 1
        key, size = c if key is None else key * span + c, size * span
    return key


def distinct_keys(key: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first, at): a row of each distinct key in the order of the keys, and each row's place among them."""
    found, at = np.unique(key, return_inverse=True)
    first = np.empty(len(found), np.int64)
    first[at] = np.arange(len(at))
    return first, at


def nearest(segs: np.ndarray, centres: np.ndarray, distance="warp") -> tuple[np.ndarray, np.ndarray]:
    """Nearest centre (lowest index on ties) and its distance. Long segments are measured only where a bound allows; at W = 8 bounds cost more than they save.

    Where many segments share their halves, the tables of the halves are filled once each (`_nearest_halves`).
    """
    if distance == "warp" and len(centres):
        halves = _shared_halves(segs, centres)
        if halves is not None:
            return _nearest_halves(segs, centres, *halves)
        if _few_values(segs, centres):
            return _nearest_bounded(segs, centres)
        best, dist = np.zeros(len(segs), np.int64), None
        for rows, columns, d in warp_blocks(segs, centres):
            if dist is None:
                dist = np.empty(len(segs), d.dtype)
            at = d.argmin(0)
            least = d[at, np.arange(d.shape[1])]
            if columns.start:
                nearer = least < dist[rows]
                best[rows] = np.where(nearer, at + columns.start, best[rows])
                dist[rows] = np.where(nearer, least, dist[rows])
            else:
                best[rows], dist[rows] = at, least
        return best, np.zeros(0, np.int32) if dist is None else dist.astype(np.int32) if dist.dtype == np.int16 else dist
    measure, best, dist = matrix_of(distance), [], []
    for at in range(0, len(segs), 4096):
        m = measure(segs[at : at + 4096], centres)
        best.append(m.argmin(1))
        dist.append(m[np.arange(len(m)), best[-1]])
    return (np.concatenate(best), np.concatenate(dist)) if best else (np.zeros(0, np.int64), np.zeros(0, np.int32))


def _shared_halves(segs: np.ndarray, centres: np.ndarray):
    """distinct_keys of the first and of the last halves of integer segments, if the distinct halves are few beside the segments."""
    if len(segs) < 2048 or not 4 <= segs.shape[1] <= 16 or centres.shape[1] < 2 or segs.dtype.kind not in "iu" or centres.dtype.kind not in "iu" or _kind(segs, centres, steps=segs.shape[1] + centres.shape[1]) is np.int64:
        return None
    out = []
    for part in (segs[:, : segs.shape[1] // 2], segs[:, segs.shape[1] // 2 :]):
        key = row_keys(list(part.T))
        if key is None:
            return None
        out.append(distinct_keys(key))
        if 6 * len(out[-1][0]) > len(segs):
            return None
    return out


def _part_rows(x: np.ndarray, y: np.ndarray, kind: type) -> np.ndarray:
    """(n, V, D): last rows of the warping tables of n sequences (h x n) against D centres (V x D)."""
    (h, n), (v, d) = x.shape, y.shape
    row = np.empty((n, v, d), kind)
    for i in range(h):
        cost = np.abs(x[i][:, None, None] - y[None])
        if i == 0:
            np.cumsum(cost, axis=1, dtype=kind, out=row)
            continue
        new = np.empty_like(row)
        np.add(row[:, 0], cost[:, 0], out=new[:, 0])
        for j in range(1, v):
            np.minimum(row[:, j], row[:, j - 1], out=new[:, j])
            np.minimum(new[:, j], new[:, j - 1], out=new[:, j])
            new[:, j] += cost[:, j]
        row = new
    return row


def _nearest_halves(segs: np.ndarray, centres: np.ndarray, begin, end) -> tuple[np.ndarray, np.ndarray]:
    """nearest() by warping distance: a path to the end of a first half and one from the end back to the last half meet at some beat of the centre.

    The rows of the tables where they meet are filled once for each distinct half, a block of centres at a time.
    """
    h, width = segs.shape[1] // 2, centres.shape[1]
    kind = _kind(segs, centres, steps=segs.shape[1] + width)
    (first, a), (last, b) = begin, end
    x, z = segs[first, :h].T.astype(kind), segs[last, h:].T[::-1].astype(kind)
    best, dist = np.zeros(len(segs), np.int64), np.full(len(segs), np.iinfo(np.int32).max, np.int32)
    some = int(np.clip((1 << 25) // (max(len(first), len(last)) * width), 1, 128))
    order = np.argsort(a, kind="stable")  # segments of one first half together
    for k in range(0, len(centres), some):
        y = np.ascontiguousarray(centres[k : k + some].T.astype(kind))
        most = max(1, (1 << 17) // y.size)
        ahead, behind = np.empty((len(first), *y.shape), kind), np.empty((len(last), *y.shape), kind)
        for at in range(0, len(first), most):
            ahead[at : at + most] = _part_rows(x[:, at : at + most], y, kind)
        for at in range(0, len(last), most):
            rows = _part_rows(z[:, at : at + most], y[::-1], kind)[:, ::-1]
            own = behind[at : at + most]
            own[:, -1] = rows[:, -1]
            np.minimum(rows[:, :-1], rows[:, 1:], out=own[:, :-1])  # on to the same beat of the centre, or to the next
        for at in range(0, len(order), most):
            pick = order[at : at + most]
            d = np.take(ahead, a[pick], axis=0)
            d += np.take(behind, b[pick], axis=0)
            least = np.minimum(d[:, 0], d[:, 1])
            for j in range(2, width):
                np.minimum(least, d[:, j], out=least)
            near = least.argmin(1)
            least = least[np.arange(len(pick)), near]
            nearer = least < dist[pick]
            pick = pick[nearer]
            best[pick], dist[pick] = near[nearer] + k, least[nearer]
    return best, dist


def _few_values(segs: np.ndarray, centres: np.ndarray, width: int = 12) -> bool:
    """Long integer segments of values near each other, for which the bound by values is exact and cheap."""
    if segs.shape[1] < width or centres.shape[1] < 2 or not len(segs) or segs.dtype.kind not in "iu" or centres.dtype.kind not in "iu":
        return False
    return max(int(segs.max()), int(centres.max())) - min(int(segs.min()), int(centres.min())) < 256 and _kind(segs, centres, steps=segs.shape[1] + centres.shape[1]) is not np.int64


def value_bounds(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Below the warping distance of every row of a to every row of b (integers of a small range): each beat aligns with some value of the other side, ends with ends."""
    low = min(int(a.min()), int(b.min()))
    values = np.arange(max(int(a.max()), int(b.max())) - low + 1, dtype=np.int32)

    def sides(x):
        """How often each value occurs in a row, and how far it is from the row's nearest value."""
        x = x - low
        times = np.bincount((np.arange(len(x))[:, None] * len(values) + x).ravel(), minlength=len(x) * len(values)).reshape(len(x), -1)
        away = np.where(times > 0, 0, 1 << 12)
        for k in range(1, len(values)):
            np.minimum(away[:, k], away[:, k - 1] + 1, out=away[:, k])
        for k in range(len(values) - 2, -1, -1):
            np.minimum(away[:, k], away[:, k + 1] + 1, out=away[:, k])
        return times.astype(np.float32), away.astype(np.float32)

    (a_times, a_away), (b_times, b_away) = sides(a), sides(b)
    one, two = a_times @ b_away.T, a_away @ b_times.T
    for i in (0, -1):
        ends = np.abs(a[:, i, None] - b[None, :, i]).astype(np.float32)
        one += ends - b_away[:, a[:, i] - low].T
        two += ends - a_away[:, b[:, i] - low]
    return np.maximum(one, two, out=one)


def _nearest_bounded(segs: np.ndarray, centres: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """nearest() by warping distance: the centre of least bound is measured first, then those whose bound is not beyond it."""
    kind = _kind(segs, centres, steps=segs.shape[1] + centres.shape[1])
    x, y = np.ascontiguousarray(segs.T.astype(kind)), np.ascontiguousarray(centres.T.astype(kind))
    best, dist = np.empty(len(segs), np.int64), np.empty(len(segs), np.int64)

    def pairs(row, column):
        d = np.empty(len(row), np.int64)
        for at in range(0, len(row), 32_768):
            r, c = row[at : at + 32_768], column[at : at + 32_768]
            d[at : at + 32_768] = warp_table(np.take(x, r, axis=1), np.take(y, c, axis=1), (len(r),), kind)
        return d

    for at in range(0, len(segs), 4096):
        bound = value_bounds(segs[at : at + 4096], centres)
        rows = np.arange(len(bound))
        first = bound.argmin(1)
        key = pairs(at + rows, first) * len(centres) + first  # distance, then the lowest index
        bound[rows, first] = np.inf
        open_, turn = rows, 8
        while len(open_):  # the next few of each row, as what is measured closes others
            some = np.argpartition(bound[open_], min(turn, bound.shape[1]) - 1, axis=1)[:, :turn]
            row, column = np.repeat(open_, some.shape[1]), some.ravel()
            may = bound[row, column] <= key[row] // len(centres)
            row, column = row[may], column[may]
            np.minimum.at(key, row, pairs(at + row, column) * len(centres) + column)
            bound[row, column] = np.inf
            open_ = open_[bound[open_].min(1) <= key[open_] // len(centres)]
            turn = min(4 * turn, bound.shape[1])
        best[at : at + 4096], dist[at : at + 4096] = key % len(centres), key // len(centres)
    return best, dist.astype(np.int32)


def warp_rows(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Warping distance of row i of a to row i of b."""
    kind = np.float64 if a.dtype.kind == "f" or b.dtype.kind == "f" else np.int32
    out = np.empty(len(a), kind)
    for at in range(0, len(a), 32_768):
        x, y = np.ascontiguousarray(a[at : at + 32_768].T.astype(kind)), np.ascontiguousarray(b[at : at + 32_768].T.astype(kind))
        rows = list(np.cumsum(np.abs(x[0][None, :] - y), axis=0, dtype=kind))
        for i in range(1, len(x)):
            diagonal = rows[0]
            rows[0] = rows[0] + np.abs(x[i] - y[0])
            for j in range(1, len(y)):
                above = rows[j]
                rows[j] = np.minimum(np.minimum(above, rows[j - 1]), diagonal) + np.abs(x[i] - y[j])
                diagonal = above
        out[at : at + 32_768] = rows[-1]
    return out


def warp_ends(query: np.ndarray, grid: np.ndarray, free: bool = True) -> np.ndarray:
    """Warping distances of a query of m beats (or of one a column, m x lines) to the columns of grid (beats x lines), a column a line.

    free: row j holds the least distance to any part that ends at beat j. Otherwise only one row: the distance to the whole column.
    Goes along the anti-diagonals of the table, so all query beats and all lines are worked on at once.
    """
    m, (beats, n) = len(query), grid.shape
    kind = _kind(query, grid, steps=m + (0 if free else beats))
    far = _far(kind)
    asked = np.ascontiguousarray(np.broadcast_to(query.astype(kind).reshape(m, -1), (m, n)))
    back = np.zeros((beats + 2 * (m - 1), n), kind)  # the beats from the last to the first, so that those of a diagonal lie together
    back[m - 1 : m - 1 + beats] = grid[::-1]
    last, two, one = (np.full((m, n), far, kind) for _ in range(3))
    cost = np.empty((m, n), kind)
    out = np.empty((beats if free else 1, n), kind)
    for t in range(beats + m - 1):
        low, high = max(0, t - beats + 1), min(m - 1, t)  # query beats whose partner lies in the grid
        at = beats + m - 2 - t
        c = np.abs(np.subtract(asked[low : high + 1], back[at + low : at + high + 1], out=cost[low : high + 1]), out=cost[low : high + 1])
        begin = max(low, 1)
        if high >= begin:
            new = np.minimum(one[begin - 1 : high], one[begin : high + 1], out=last[begin : high + 1])
            np.minimum(new, two[begin - 1 : high], out=new)
            np.add(new, c[begin - low :], out=new)
        if low == 0:
            np.add(c[0], 0 if free or t == 0 else one[0], out=last[0])
        if free and high == m - 1:
            out[t - m + 1] = last[m - 1]
        last, two, one = two, one, last
    if not free:
        out[0] = one[m - 1]
    return out if kind is np.float64 else out.astype(np.int64)


Lines = list[tuple[np.ndarray, np.ndarray, np.ndarray]]


def line_grids(lines: list[np.ndarray]) -> Lines:
    """(places, sizes, beats x lines) of lines of like length together, without the empty ones: at most half of a grid is padding."""
    size = np.array([len(x) for x in lines], np.int64)
    order = np.argsort(size, kind="stable")[::-1]
    order, out, at = order[size[order] > 0], [], 0
    while at < len(order):
        longest = size[order[at]]
        stop = min(len(order), at + max(1, (1 << 21) // longest))
        stop = at + max(1, int((2 * size[order[at:stop]] >= longest).sum()))
        pick, at = order[at:stop], stop
        grid = np.zeros((longest, len(pick)), np.result_type(*(lines[i].dtype for i in pick)))
        for k, i in enumerate(pick):
            grid[: size[i], k] = lines[i]
        out.append((pick, size[pick], grid.astype(np.int16) if grid.dtype.kind in "iu" and np.abs(grid).max() < 1 << 12 else grid))
    return out


def part_ends(query: np.ndarray, grids: Lines):
    """(places, sizes, grid, ends): warp_ends of some columns at a time; FAR at beats beyond a line's end."""
    most = max(1, 40_000 // max(1, len(query)))
    for pick, size, grid in grids:
        for at in range(0, len(pick), most):
            cols = slice(at, at + most)
            part = grid[: size[cols].max(), cols]
            ends = warp_ends(query, part)
            ends[np.arange(len(part))[:, None] >= size[None, cols]] = FAR
            yield pick[cols], size[cols], part, ends


def subsequence_warp(query: np.ndarray, lines: list[np.ndarray]) -> np.ndarray:
    """Least warping distance of the whole query to any contiguous part of each line (free start and end)."""
    if not len(query):
        return np.zeros(len(lines), np.int64)
    return subsequence_warps(np.asarray(query)[None, :], line_grids([np.asarray(x) for x in lines]), len(lines))[0]


def subsequence_warps(queries: np.ndarray, grids: Lines, n: int) -> np.ndarray:
    """The same for queries of one length (a row each) and n lines: queries x lines. Few lines are measured against several queries at once."""
    out = np.full((len(queries), n), int(FAR), np.int64)
    m = queries.shape[1]
    for pick, size, grid in grids:
        cols = max(1, min(len(pick), 40_000 // m))
        for at in range(0, len(pick), cols):
            own = pick[at : at + cols]
            part = grid[: size[at : at + cols].max(), at : at + cols]
            past = np.arange(len(part))[:, None] >= size[None, at : at + cols]  # beats beyond a line's end
            some = max(1, 40_000 // (m * len(own)))
            for k in range(0, len(queries), some):
                asked = queries[k : k + some]
                ends = warp_ends(np.repeat(asked, len(own), axis=0).T, np.tile(part, (1, len(asked)))).reshape(len(part), len(asked), len(own))
                np.copyto(ends, int(FAR), where=past[:, None, :])
                out[k : k + some, own] = ends.min(0)
    return out


def window_warp(query: np.ndarray, grids: Lines, best: np.ndarray, limit: np.ndarray | None = None) -> None:
    """Least warping distance of the query to any whole window of its own length, into best (a value a line, which it may only lower).

    A window is not nearer than the best part that ends with it: windows are measured in the order of that bound, up to the
    largest value of limit, the best so far of other lines (None: all). Lines whose distance exceeds what limit and best then
    hold together may keep a larger one.
    """
    m, found = len(query), []
    if not m:
        return
    parts = []
    for pick, size, part, ends in part_ends(query, grids):
        if len(part) < m:
            continue
        start, col = np.nonzero(np.arange(m - 1, len(part))[:, None] < size[None, :])
        bound = ends[start + m - 1, col]
        keep = bound < best[pick[col]]
        found.append(np.stack([bound, np.full(len(bound), len(parts)), start, col, pick[col]])[:, keep])
        parts.append(part)
    if not found:
        return
    bound, of, start, col, line = np.concatenate(found, axis=1)
    most, at = max(64, 40_000 // m), 0
    order = np.argsort(bound, kind="stable")
    while at < len(order):
        pick = order[at : at + most]
        at += len(pick)
        last = FAR if limit is None else np.sort(np.r_[limit, best])[len(limit) - 1]
        if bound[pick[0]] > last:
            break
        pick = pick[(bound[pick] <= last) & (bound[pick] < best[line[pick]])]
        for p in np.unique(of[pick]):
            own = pick[of[pick] == p]
            windows = parts[p][start[own][None, :] + np.arange(m)[:, None], col[own][None, :]]
            np.minimum.at(best, line[own], warp_ends(query, windows, free=False)[0])


def warp_expr(a: Column, b: Column) -> Column:
    """Warping distance as higher-order functions; slow, for checks inside the engine."""

    def next_row(row, x):
        def cell(acc, k):
            above = F.element_at(row, k)
            side = F.when(k > 1, F.least(F.element_at(acc, -1), F.element_at(row, F.greatest(k - 1, F.lit(1)))))
            best = F.coalesce(F.least(above, side), above)
            return F.concat(acc, F.array(best + F.abs(x - F.element_at(b, k))))

        return F.aggregate(F.sequence(F.lit(1), F.size(b)), F.array().cast("array<int>"), cell)

    first = F.aggregate(
        F.sequence(F.lit(1), F.size(b)), F.array().cast("array<int>"),
        lambda acc, k: F.concat(acc, F.array(F.coalesce(F.get(acc, k - 2), F.lit(0)) + F.abs(F.element_at(a, 1) - F.element_at(b, k)))),
    )
    rest = F.aggregate(F.slice(a, F.lit(2), F.size(a)), first, next_row)
    return F.when((F.size(a) > 0) & (F.size(b) > 0), F.element_at(rest, -1)).when((F.size(a) == 0) & (F.size(b) == 0), F.lit(0))
