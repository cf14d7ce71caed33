"""Codebooks: D centres of W beats, found by a K-means scheme under a chosen distance.

Segments are reduced to distinct ones with weights first; every later pass runs
over that dictionary. Assignment is an Arrow kernel against broadcast centres
(D x W numbers). Centre updates never gather a cluster in one task: medoid
candidates are the most frequent members, bounded in number, and the weighted
sums against them are added up by the shuffle.
"""

from __future__ import annotations

import pickle
from dataclasses import dataclass, field

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import RDD, StorageLevel, cloudpickle
from pyspark.sql import Column, DataFrame, SparkSession, Window, functions as F, types as T

from ..functions.distance import matrix_of, nearest, warp_own, warp_rows
from ..functions.pitchline import collapse
from .ranks import ranked
from .segment import segment_dictionary, spread


@dataclass
class Codebook:
    """Centres and the parameters under which they may be reused."""

    centres: np.ndarray
    weights: np.ndarray
    width: int
    distance: str = "warp"
    meta: dict = field(default_factory=dict)
    ids: DataFrame | None = None  # identity codebook: (seg, cid, weight), never gathered

    def __reduce__(self):
        """By value, so that a distance of one's own may be any function."""
        return _codebook, (cloudpickle.dumps(self.__dict__),)

    @property
    def size(self) -> int:
        return len(self.centres) if self.ids is None else self.meta["size"]

    @staticmethod
    def identity(ids: DataFrame, width: int, distance: str = "warp", meta: dict | None = None) -> "Codebook":
        """Every distinct segment its own dimension: ids has seg, cid and weight, and is joined."""
        meta = {"init": "identity"} if meta is None else meta
        return Codebook(np.zeros((0, width), np.int32), np.zeros(0, np.int64), width, distance, meta if "size" in meta else {**meta, "size": ids.count()}, ids)

    def assign(self, segs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        if self.meta.get("levels", 1) == 2:
            return self._two_level(segs)
        return nearest(segs, self.centres, self.distance)

    def _two_level(self, segs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Compare with about sqrt(D) heads, then only with the members of the best two heads (approximate)."""
        heads, member = np.array(self.meta["heads"]), np.array(self.meta["member_of"])
        m = matrix_of(self.distance)(segs, self.centres[heads])
        top = np.argsort(m, axis=1, kind="stable")[:, :2]
        best, dist = np.full(len(segs), -1, np.int64), np.full(len(segs), np.inf)
        for h in range(len(heads)):
            rows = np.flatnonzero((top == h).any(1))
            own = np.flatnonzero(member == h)
            if len(rows) and len(own):
                i, d = nearest(segs[rows], self.centres[own], self.distance)
                better = (d < dist[rows]) | ((d == dist[rows]) & (own[i] < best[rows]))
                best[rows[better]], dist[rows[better]] = own[i][better], d[better]
        return best, dist

    def frame(self, spark: SparkSession) -> DataFrame:
        if self.ids is not None:
            return self.ids.select("cid", F.transform("seg", lambda x: x.cast("double")).alias("centre"), "weight")
        rows = [(i, [float(x) for x in c], int(w)) for i, (c, w) in enumerate(zip(self.centres, self.weights))]
        return spark.createDataFrame(rows, "cid int, centre array<double>, weight long")

    @staticmethod
    def of(frame: DataFrame, width: int, **meta) -> "Codebook":
        rows = sorted(frame.collect(), key=lambda r: r["cid"])
        centres = np.array([r["centre"] for r in rows]).reshape(-1, width)
        if len(centres) and (centres == np.round(centres)).all():
            centres = centres.astype(np.int32)
        return Codebook(centres, np.array([r["weight"] for r in rows]), width, meta.pop("distance", "warp"), meta)


def _codebook(state: bytes) -> Codebook:
    return Codebook(**pickle.loads(state))


def segs_of(column: pa.Array | pa.ChunkedArray, width: int) -> np.ndarray:
    """Fixed-width segments of an Arrow list column as a matrix."""
    flat = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return flat.flatten().to_numpy(zero_copy_only=False).reshape(-1, width)


def with_assignment(dictionary: DataFrame, book: Codebook, keep: list[str] | None = None) -> DataFrame:
    """dictionary's columns plus cid and dist; nothing is shuffled."""
    keep = dictionary.columns if keep is None else keep
    if book.ids is not None:
        known = dictionary.select(*keep, F.col("seg").alias("__seg")).join(book.ids.select(F.col("seg").alias("__seg"), F.col("cid").alias("__cid")), "__seg", "left")
        return known.select(*keep, F.coalesce("__cid", F.lit(-1)).alias("cid"), F.when(F.col("__cid").isNull(), F.lit(None)).otherwise(F.lit(0.0)).cast("double").alias("dist"))
    shipped = dictionary.sparkSession.sparkContext.broadcast(book)
    kinds = dict(dictionary.dtypes)
    fields = ", ".join([*(f"`{c}` {kinds[c]}" for c in keep), "cid int", "dist double"])
    src = dictionary.select(*keep, F.col("seg").alias("__seg"))

    def run(batches):
        b = shipped.value
        for batch in batches:
            cid, dist = b.assign(segs_of(batch.column("__seg"), b.width))
            yield pa.RecordBatch.from_arrays([*(batch.column(i) for i in range(len(keep))), pa.array(cid, pa.int32()), pa.array(dist, pa.float64())], names=[*keep, "cid", "dist"])

    return src.mapInArrow(run, fields)


def assign_clusters(segments: DataFrame, book: Codebook, dedupe: bool = True) -> DataFrame:
    """Segments with their cid: through the dictionary (each distinct segment measured once, joined back), or directly."""
    if not dedupe:
        return with_assignment(segments, book).drop("dist")
    known = with_assignment(segment_dictionary(segments).drop("weight"), book).drop("dist")
    return segments.join(known, "seg").select(*segments.columns, "cid")


def seed_frequent(dictionary: DataFrame, size: int) -> DataFrame:
    """(cid, seg, weight): the most frequent run-collapsed forms, each by its most frequent segment; ties by segment.

    Distinct after collapsing, as two segments of one collapsed form are at warping distance 0.
    """
    forms = dictionary.groupBy(collapse(F.col("seg")).alias("form")).agg(
        F.sum("weight").alias("total"), F.min(F.struct((-F.col("weight")).alias("w"), F.col("seg"))).getField("seg").alias("seg")
    )
    top = forms.orderBy(F.desc("total"), "seg").limit(size)
    return top.select((F.row_number().over(Window.orderBy(F.desc("total"), "seg")) - 1).alias("cid"), "seg", F.col("total").alias("weight"))


def _start(dictionary: DataFrame, size: int, init: str, seed: int, distance) -> np.ndarray:
    if init == "frequent":
        return np.array([r["seg"] for r in seed_frequent(dictionary, size).orderBy("cid").collect()], np.int32)
    forms = dictionary.groupBy(collapse(F.col("seg")).alias("form")).agg(F.sum("weight").alias("w"), F.min("seg").alias("seg"))
    if init == "random":
        rows = forms.orderBy(F.xxhash64("form", F.lit(seed)), "seg").limit(size).collect()
        return np.array([r["seg"] for r in rows], np.int32)
    if init == "weighted":
        # a few rounds of oversampled weighted picks (by distance to what is picked), then the heaviest
        picked = np.array([r["seg"] for r in forms.orderBy(F.desc("w"), "seg").limit(max(1, size // 8)).collect()], np.int32)
        for turn in range(8):
            if len(picked) >= size:
                break
            far = with_assignment(forms.select("seg", "w"), Codebook(picked, np.zeros(len(picked)), picked.shape[1], distance))
            u = (F.pmod(F.xxhash64("seg", F.lit(seed + turn)), F.lit(1 << 20)) + 1) / F.lit(float(1 << 20))
            rows = far.where("dist > 0").orderBy((-F.log(u) / (F.col("dist") * F.col("w"))), "seg").limit(-(-size // 4)).collect()
            if not rows:
                break
            picked = np.concatenate([picked, np.array([r["seg"] for r in rows], np.int32)])
        return picked[:size]
    raise ValueError(init)


def _aligned(segs: np.ndarray, centres: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(row, beat of the centre, value) along the best warp of each row to its own centre."""
    n, w, v = len(segs), segs.shape[1], centres.shape[1]
    kind = np.float64 if segs.dtype.kind == "f" or centres.dtype.kind == "f" else np.int64
    x, y = np.ascontiguousarray(segs.T.astype(kind)), np.ascontiguousarray(centres.T.astype(kind))
    came, above = np.empty((w, v, n), np.int8), None  # 0 from the diagonal, 1 from above, 2 from the side, in this order on ties
    came[0], came[:, 0] = 2, 1
    for i in range(w):
        now = []
        for j in range(v):
            cost = np.abs(x[i] - y[j])
            if i and j:
                near = np.minimum(above[j - 1], above[j])
                came[i, j] = np.where(now[-1] < near, 2, above[j] < above[j - 1])
                cost += np.minimum(near, now[-1])
            elif i or j:
                cost += above[0] if i else now[-1]
            now.append(cost)
        above = now
    came = came.ravel()
    row, i, j = np.arange(n), np.full(n, w - 1), np.full(n, v - 1)
    out = []
    while len(row):
        out.append((row, j, segs[row, i]))
        more = np.flatnonzero((i > 0) | (j > 0))
        row, i, j = row[more], i[more], j[more]
        step = came[(i * v + j) * n + row]
        i, j = i - (step < 2), j - (step != 1)
    return tuple(np.concatenate(x) for x in zip(*out))


def _cells(cid: np.ndarray, beat: np.ndarray, value: np.ndarray, weight: np.ndarray, width: int) -> np.ndarray:
    """Rows (cid, beat, value, weight) in order, equal ones added up."""
    value = value.astype(np.int64)
    low = int(value.min())
    span = int(value.max()) - low + 1
    key = (cid.astype(np.int64) * width + beat) * span + (value - low)
    if int(key.max()) < 1 << 22:
        total = np.bincount(key, weight)
        found = np.flatnonzero(np.bincount(key))
        total = total[found]
    else:
        found, at = np.unique(key, return_inverse=True)
        total = np.bincount(at, weight)
    return np.column_stack([found // span // width, found // span % width, found % span + low, total]).astype(np.int64)


def _sorted_cells(parts: list[np.ndarray]) -> np.ndarray:
    """Rows (cid, beat, value, weight) of all parts in order, equal ones added up."""
    rows = np.concatenate(parts)
    rows = rows[np.lexsort(rows.T[2::-1])]
    first = np.flatnonzero(np.r_[True, (rows[1:, :3] != rows[:-1, :3]).any(1)]) if len(rows) else np.zeros(0, np.int64)
    return np.column_stack([rows[first, :3], np.add.reduceat(rows[:, 3], first)]) if len(rows) else rows


def _lower_medians(parts: list[np.ndarray]) -> np.ndarray:
    """(cid, beat, value): the weighted lower median of the cells of each cluster and beat."""
    rows = _sorted_cells(parts)
    if not len(rows):
        return rows[:, :3]
    first = np.flatnonzero(np.r_[True, (rows[1:, :2] != rows[:-1, :2]).any(1)])
    size = np.diff(np.r_[first, len(rows)])
    upto = np.cumsum(rows[:, 3])
    upto -= np.repeat(upto[first] - rows[first, 3], size)
    half = np.flatnonzero(2 * upto >= np.repeat(np.add.reduceat(rows[:, 3], first), size))
    return rows[half[np.unique(np.repeat(np.arange(len(first)), size)[half], return_index=True)[1]], :3]


def _blocks(dictionary: DataFrame) -> RDD:
    """Blocks (segs, weight, cid, dist) of at most 65,536 rows or one Arrow batch more, in the order of weight (ties by segment), as the rounds keep them.

    Without columns cid and dist these are None. Rounds over blocks cost no plan and no rows to take apart.
    """
    names = [c for c in ("weight", "cid", "dist") if c in dictionary.columns]

    def block(held: list[pa.RecordBatch]) -> pa.RecordBatch:
        column = {c: np.concatenate([b.column(c).to_numpy(zero_copy_only=False) for b in held]) for c in names}
        segs = np.concatenate([segs_of(b.column("seg"), len(b.column("seg")[0])) for b in held])
        order = np.lexsort((*segs.T[::-1], -column["weight"]))
        return pa.RecordBatch.from_arrays([pa.array([pickle.dumps((segs[order], *(column[c][order] if c in column else None for c in ("weight", "cid", "dist"))))], pa.binary())], names=["block"])

    def run(batches):
        held = []
        for batch in batches:
            if batch.num_rows:
                held.append(batch)
            if sum(b.num_rows for b in held) >= 65_536:
                yield block(held)
                held = []
        if held:
            yield block(held)

    kept = dictionary.select("seg", F.col("weight").cast("long").alias("weight"), *names[1:])
    return kept.mapInArrow(run, "block binary").rdd.map(lambda r: pickle.loads(r["block"]))


def _assigned(blocks: RDD, book: Codebook, changed: np.ndarray | None = None) -> RDD:
    """Blocks with each row's nearest centre. changed: the centres that are not those of the last round; all others are not measured again.

    A row whose own centre stays is compared with the changed ones only. One whose own centre changed has it if a changed
    centre is nearer than the old one was (or as near with no higher id), as none of the rest is; otherwise all are measured.
    """
    shipped = blocks.context.broadcast((book, changed))

    def run(block):
        book, changed = shipped.value
        segs, weight, cid, dist = block
        if changed is None or cid is None:
            return segs, weight, *book.assign(segs)
        if not len(changed):
            return block
        at, d = nearest(segs, book.centres[changed], book.distance)
        at = changed[at]
        nearer = (d < dist) | ((d == dist) & (at <= cid))
        again = np.flatnonzero(np.isin(cid, changed) & ~nearer)
        cid, dist = np.where(nearer, at, cid), np.where(nearer, d, dist)
        if len(again):
            cid[again], dist[again] = book.assign(segs[again])
        return segs, weight, cid, dist

    return blocks.map(run)


def _owners(blocks: RDD, size: int, part, merge) -> list:
    """merge(parts) of every owner: part(blocks of a task) gives rows by cluster, those of cluster c go to owner c mod owners.

    part yields (owner, rows) for owners 0 ... n - 1; no more than its rows is shuffled, and each owner's answer is collected.
    """
    n = max(1, min(size, blocks.context.defaultParallelism, 16))
    return blocks.mapPartitions(lambda some: part(some, n)).partitionBy(n, int).mapPartitions(lambda rows: [merge(found)] if (found := [x for _, x in rows]) else []).collect()


def _clusters(blocks: RDD, size: int, width: int, cap: int) -> tuple[np.ndarray, float, dict[int, np.ndarray]]:
    """Weight of each cluster, cost of all, and each cluster's first `cap` members in the order of weight (ties by segment).

    A task sends its own weights, costs and first members, so the shuffle carries no more than these.
    """

    def first(rows: np.ndarray) -> np.ndarray:
        at = np.searchsorted(rows[:, 0], rows[:, 0])
        return rows[np.arange(len(rows)) - at < cap]

    def part(some, n):
        rows, w, c = np.zeros((0, width + 2), np.int64), np.zeros(size), np.zeros(size)
        for segs, weight, cid, dist in some:
            w += np.bincount(cid, weight, size)
            c += np.bincount(cid, weight * dist, size)
            if cap:
                order = np.argsort(cid, kind="stable")  # a block lies in the order of weight
                own = cid[order]
                order = order[np.arange(len(own)) - np.searchsorted(own, own) < cap]
                more = np.column_stack([cid[order], -weight[order], segs[order]])
                rows = more if not len(rows) else _first_rows(np.concatenate([rows, more]), first)
        for i in range(n):
            yield i, (i, n, w[i::n], c[i::n], rows[rows[:, 0] % n == i])

    def merge(found):
        i, n = found[0][:2]
        return i, n, sum(x[2] for x in found), sum(x[3] for x in found), _first_rows(np.concatenate([x[4] for x in found]), first)

    w, cost, heads = np.zeros(size, np.int64), 0.0, {}
    for i, n, own, c, rows in _owners(blocks, size, part, merge):
        w[i::n], cost = own.astype(np.int64), cost + float(c.sum())
        ids, at = np.unique(rows[:, 0], return_index=True)
        heads |= dict(zip(ids.tolist(), np.split(rows[:, 2:], at[1:]) if len(ids) else []))
    return w, cost, heads


def _first_rows(rows: np.ndarray, first) -> np.ndarray:
    return first(rows[np.lexsort(rows.T[::-1])])


def _farthest(blocks: RDD, count: int) -> np.ndarray:
    """The `count` segments of largest weight times distance, ties by segment, without those at distance 0."""

    def best(segs, far):
        order = np.lexsort((*segs.T[::-1], -far))[:count]
        return segs[order], far[order]

    def run(some):
        held = None
        for segs, weight, _, dist in some:
            pick = np.flatnonzero(dist > 0)
            own = best(segs[pick], dist[pick].astype(np.float64) * weight[pick])
            held = own if held is None else best(np.concatenate([held[0], own[0]]), np.concatenate([held[1], own[1]]))
        return [] if held is None else [held]

    return blocks.mapPartitions(run).treeReduce(lambda x, y: best(np.concatenate([x[0], y[0]]), np.concatenate([x[1], y[1]])))[0]


def _medians(blocks: RDD, centres: np.ndarray, aligned: bool) -> np.ndarray:
    """Weighted lower median of the members' values at each beat (aligned: of those that the best warp to the centre puts there); places without values stay."""
    shipped = blocks.context.broadcast(centres)

    def part(some, n):
        parts = [np.zeros((0, 4), np.int64)]
        for segs, weight, cid, _ in some:
            for at in range(0, len(segs), 8192):
                own, c, w = segs[at : at + 8192], cid[at : at + 8192], weight[at : at + 8192]
                row, beat, value = _aligned(own, shipped.value[c]) if aligned else (np.repeat(np.arange(len(own)), own.shape[1]), np.tile(np.arange(own.shape[1]), len(own)), own.ravel())
                parts.append(_cells(c[row], beat, value, w[row], centres.shape[1]))
                if len(parts) > 32:
                    parts = [_sorted_cells(parts)]
        rows = _sorted_cells(parts)
        for i in range(n):
            yield i, rows[rows[:, 0] % n == i]

    out = centres.copy()
    for found in _owners(blocks, len(centres), part, _lower_medians):
        out[found[:, 0], found[:, 1]] = found[:, 2]
    return out


def _barycentres(blocks: RDD, centres: np.ndarray, rounds: int = 3) -> np.ndarray:
    """Warp-aligned weighted medians of all members of each cluster around its centre."""
    for _ in range(rounds):
        new = _medians(blocks, centres, True)
        if np.array_equal(new, centres):
            break
        centres = new
    return centres


def _sums(blocks: RDD, rows: np.ndarray, of: np.ndarray, distance) -> np.ndarray:
    """Weighted distance of all members of cluster of[i] to rows[i], summed up; the rows lie cluster by cluster."""
    shipped = blocks.context.broadcast((rows, of))

    def run(some):
        rows, of = shipped.value
        found, at, size = np.unique(of, return_index=True, return_counts=True)
        total, classes = np.zeros(len(rows)), np.ceil(np.log2(size)).astype(int)
        for segs, weight, cid, _ in some:
            place = np.searchsorted(found, cid).clip(max=len(found) - 1)
            for k in np.unique(classes):  # clusters of about as many rows at once
                own = np.flatnonzero((found[place] == cid) & (classes[place] == k))
                if not len(own):
                    continue
                own = own[np.argsort(cid[own], kind="stable")]
                if distance == "warp":
                    group = np.flatnonzero(classes == k)
                    index = at[group, None] + np.minimum(np.arange(1 << k), size[group, None] - 1)  # the last again beyond the end
                    parts = ((own[r], d) for r, d in warp_own(segs[own], rows[index], np.searchsorted(group, place[own])))
                else:
                    parts = ((pick, matrix_of(distance)(segs[pick], rows[at[c] : at[c] + size[c]]).T) for pick in np.split(own, np.flatnonzero(np.diff(cid[own])) + 1) for c in place[pick[:1]])
                for pick, d in parts:
                    held, cut = np.unique(place[pick], return_index=True)
                    sums = np.add.reduceat(d * weight[pick].astype(np.float64), cut, axis=1)
                    for c, own_sums in zip(held, sums.T):
                        total[at[c] : at[c] + size[c]] += own_sums[: size[c]]
        return [total]

    return blocks.mapPartitions(run).treeReduce(np.add)


def _value_sums(blocks: RDD, size: int, distance):
    """(low, ends, middle): of each cluster the distance of all first and of all last values to each value, and how often each value lies between; None where no bound is known."""
    ends = blocks.map(lambda b: (int(b[0].min()), int(b[0].max())) if b[0].dtype.kind in "iu" else (0, 1 << 30)).reduce(lambda x, y: (min(x[0], y[0]), max(x[1], y[1])))
    low, span = ends[0], ends[1] - ends[0] + 1
    if distance != "warp" or span > 512:
        return None

    def run(some):
        out = np.zeros((3, size * span), np.int64)
        for segs, weight, cid, _ in some:
            cell = cid[:, None] * span + (segs - low)
            for i, pick in enumerate((slice(0, 1), slice(segs.shape[1] - 1, None) if segs.shape[1] > 1 else slice(0, 0), slice(1, -1))):
                out[i] += np.bincount(cell[:, pick].ravel(), np.repeat(weight, cell[:, pick].shape[1]), size * span).astype(np.int64)
        return [out]

    first, last, middle = blocks.mapPartitions(run).treeReduce(np.add).reshape(3, size, span)
    away = np.abs(np.arange(span)[:, None] - np.arange(span))
    return low, np.stack([first @ away, last @ away]), middle


def _sum_bounds(segs: np.ndarray, cid: np.ndarray, known) -> np.ndarray:
    """Below the weighted warping distances of all members of each row's cluster to the row: ends align with ends, each value between with some value of the row."""
    if known is None:
        return np.zeros(len(segs), np.int64)
    low, (first, last), middle = known
    out = first[cid, segs[:, 0] - low] + last[cid, segs[:, -1] - low]
    values = np.arange(middle.shape[1], dtype=np.int32)
    for at in range(0, len(segs), 4096):
        own = segs[at : at + 4096].astype(np.int32) - low
        away = np.abs(own[:, 0, None] - values)
        for i in range(1, own.shape[1]):
            np.minimum(away, np.abs(own[:, i, None] - values), out=away)
        out[at : at + 4096] += (away * middle[cid[at : at + 4096]]).sum(1)
    return out


def _medoids(blocks: RDD, book: Codebook, heads: dict[int, np.ndarray]) -> np.ndarray:
    """The member of each cluster with the least sum of distances to all members, ties in the order of weight, then of segment; heads: the first of them in this order.

    Only members whose bound is not beyond the least sum known are measured, those of least bound first, some of each cluster a turn.
    """
    centres, width = book.centres.copy(), book.width
    if not heads:
        return centres
    limit, order = np.full(len(centres), -1.0), {}
    of = np.array([c for c in sorted(heads) for _ in heads[c]], np.int64)
    total = _sums(blocks, np.concatenate([heads[c] for c in sorted(heads)]), of, book.distance)
    for c in heads:
        own = total[of == c]
        centres[c], limit[c], order[c] = heads[c][own.argmin()], own.min(), ()  # before all others
    known = blocks.context.broadcast(_value_sums(blocks, len(centres), book.distance))
    after, most = np.full((len(centres), width + 2), np.iinfo(np.int64).min), 32
    while True:
        shipped = blocks.context.broadcast((limit, after, most))

        def first(rows):
            at = np.searchsorted(rows[:, 0], rows[:, 0])
            return rows[np.arange(len(rows)) - at < shipped.value[2]]

        def part(some):
            limit, after, _ = shipped.value
            held = np.zeros((0, width + 3), np.int64)
            for segs, weight, cid, _ in some:
                pick = np.flatnonzero(limit[cid] >= 0)
                bound = _sum_bounds(segs[pick], cid[pick], known.value)
                keep = bound <= limit[cid[pick]]
                pick, bound = pick[keep], bound[keep]
                rows = np.column_stack([cid[pick], bound, -weight[pick], segs[pick]]).astype(np.int64)
                beyond, tied = np.zeros(len(rows), bool), np.ones(len(rows), bool)
                for i in range(width + 2):
                    x, y = rows[:, i + 1], after[rows[:, 0], i]
                    beyond |= tied & (x > y)
                    tied &= x == y
                held = _first_rows(np.concatenate([held, rows[beyond]]), first)
            return [held]

        rows = blocks.mapPartitions(part).treeReduce(lambda x, y: _first_rows(np.concatenate([x, y]), first))
        if not len(rows):
            return centres
        total = _sums(blocks, rows[:, 3:].astype(np.int32), rows[:, 0], book.distance)
        found, at, size = np.unique(rows[:, 0], return_index=True, return_counts=True)
        more = np.full(len(centres), -1.0)
        for c, i, n in zip(found, at, size):
            for j in np.flatnonzero(total[i : i + n] <= limit[c]) + i:
                key = tuple(rows[j, 2:])
                if (total[j], key) < (limit[c], order[c]):
                    centres[c], limit[c], order[c] = rows[j, 3:], total[j], key
            after[c] = rows[i + n - 1, 1:]
            more[c] = limit[c] if n == most else -1.0
        if (more < 0).all():
            return centres
        limit, most = more, max(64, 65_536 // int((more >= 0).sum()))


def _updated(assigned: RDD | DataFrame, book: Codebook, update: str, cap: int | None, heads: dict[int, np.ndarray] | None = None) -> np.ndarray:
    """New centres; a cluster without members keeps its own. heads: the first `cap` members of each cluster, where they are known."""
    blocks = _blocks(assigned) if isinstance(assigned, DataFrame) else assigned
    width, centres = book.width, book.centres.astype(np.float64 if update in ("mean",) else book.centres.dtype).copy()
    if update == "mean":

        def values(some, n):
            total, w = np.zeros((len(centres), width)), np.zeros(len(centres))
            for segs, weight, cid, _ in some:
                w += np.bincount(cid, weight, len(centres))
                for i in range(width):
                    total[:, i] += np.bincount(cid, weight * segs[:, i], len(centres))
            for i in range(n):
                yield i, (i, n, total[i::n], w[i::n])

        for i, n, total, w in _owners(blocks, len(centres), values, lambda found: (*found[0][:2], sum(x[2] for x in found), sum(x[3] for x in found))):
            own = np.flatnonzero(w)
            centres[i + n * own] = np.round(total[own] / w[own, None], 6)
        return centres
    if update == "median":
        return _medians(blocks, centres, False)
    if update == "barycenter":
        return _barycentres(blocks, np.round(book.centres).astype(np.int32))
    if update != "medoid":
        raise ValueError(update)
    if heads is None:
        heads = _clusters(blocks, len(centres), width, 64 if cap is None else cap)[2]
    if cap is None:
        return _medoids(blocks, book, heads)
    most = max(map(len, heads.values()), default=0)
    table = np.zeros((len(centres), most, width), np.int32)  # candidates of each cluster, the first again beyond the last
    size = np.zeros(len(centres), np.int64)
    for c, rows in heads.items():
        table[c], size[c] = rows[0], len(rows)
        table[c, : len(rows)] = rows
    shipped = blocks.context.broadcast((table, size))
    distance = book.distance

    def sums(some, n):
        table, size = shipped.value
        total = np.zeros(table.shape[:2])
        for segs, weight, cid, _ in some:
            weight = weight.astype(np.float64)
            order = np.argsort(cid, kind="stable")
            found, at = np.unique(cid[order], return_index=True)
            if len(found) and distance == "warp":  # all clusters of the block at once
                for rows, d in warp_own(segs[order], table, cid[order]):
                    own, cut = np.unique(cid[order[rows]], return_index=True)
                    total[own] += np.add.reduceat(d * weight[order[rows]], cut, axis=1).T
            elif len(found):
                measure = matrix_of(distance)
                for c, pick in zip(found, np.split(order, at[1:])):
                    d = measure(segs[pick], table[c, : size[c]]).astype(np.float64)
                    total[c, : size[c]] += (d * weight[pick][:, None]).sum(0)
        for i in range(n):
            yield i, (i, n, total[i::n])

    for i, n, total in _owners(blocks, len(centres), sums, lambda found: (*found[0][:2], sum(x[2] for x in found))):
        for c, own in zip(range(i, len(centres), n), total):
            if size[c]:
                centres[c] = table[c, own[: size[c]].argmin()]
    return centres


def train_codebook(
    segments: DataFrame, size: int = 400, distance: str = "warp", update: str = "medoid", init: str = "frequent", iters: int = 20, tol: float = 1e-3, seed: int = 0,
    cap: int | None = 64, sample_rows: int | None = None, levels: int = 1, weighted: bool = False, even: bool = False,
) -> Codebook:
    """K-means scheme over all segments (or a dictionary with column weight); the best codebook of all rounds.

    cap: a medoid is the best of so many members, the heaviest; None: of all of them.
    sample_rows: train on at most about so many distinct segments, by hash; all segments are still assigned later.
    even: the dictionary is dealt to one task a core already.
    Empty clusters are re-seeded with the farthest heavy segments, so `size` is kept where enough segments exist.
    """
    spark = segments.sparkSession
    dictionary = segments if weighted else segment_dictionary(segments)
    width = F.size("seg")
    if init == "identity":
        ids = ranked(dictionary.select("seg", "weight"), "seg", name="cid").withColumn("cid", F.col("cid").cast("int"))
        first = ids.select(width.alias("w")).first()
        return Codebook.identity(ids.select("seg", "cid", F.col("weight").cast("long").alias("weight")), first["w"] if first else 0, distance)
    whole, held = dictionary, sample_rows is not None and not dictionary.is_cached
    if held:
        whole.persist()  # counted, then read
    n = whole.count() if sample_rows is not None else 0
    if sample_rows is not None and n > sample_rows:
        keep = int((1 << 30) * sample_rows / n)
        dictionary = dictionary.where(F.pmod(F.xxhash64("seg", F.lit(seed)), F.lit(1 << 30)) < keep)
    dictionary = (dictionary if even and dictionary is whole else spread(dictionary, "seg")).persist()  # every round takes long over few bytes
    try:
        centres = _start(dictionary, size, init, seed, distance)
        w = int(dictionary.select(width.alias("w")).first()["w"]) if len(centres) == 0 else centres.shape[1]
        meta = {"distance": distance, "update": update, "init": init, "iters": iters, "seed": seed, "objective": []}
        book = Codebook(centres, np.zeros(len(centres), np.int64), w, distance, meta)
        best, best_cost = book, np.inf
        blocks, changed = _blocks(dictionary), None
        for turn in range(iters + 1):
            before, blocks = blocks, _assigned(blocks, book, changed).persist(StorageLevel.MEMORY_AND_DISK)
            weights, cost, heads = _clusters(blocks, book.size, w, (64 if cap is None else cap) if update == "medoid" else 0)
            before.unpersist()
            book.weights = weights
            meta["objective"].append(cost)
            gain = (best_cost - cost) / max(cost, 1.0)
            if cost < best_cost:
                best, best_cost = book, cost
            if turn == iters or (turn and gain < tol and cost > 0) or cost == 0:
                break
            centres = _updated(blocks, book, update, cap, heads)
            empty = np.flatnonzero(weights == 0)
            if len(empty):
                far = _farthest(blocks, len(empty))
                centres[empty[: len(far)]] = far
            changed = np.flatnonzero((centres != book.centres).any(1))
            book = Codebook(centres, np.zeros(len(centres), np.int64), w, distance, meta)
        blocks.unpersist()
    finally:
        dictionary.unpersist()
        if held:
            whole.unpersist()
    if levels == 2 and best.size > 3:
        heads = np.argsort(-best.weights, kind="stable")[: int(np.ceil(np.sqrt(best.size)))]
        member = nearest(best.centres, best.centres[heads], distance)[0]
        best.meta |= {"levels": 2, "heads": heads.tolist(), "member_of": member.tolist()}
    del spark
    return best


def codebook_stats(dictionary: DataFrame, book: Codebook) -> DataFrame:
    """(cid, members, weight, error): cluster sizes and quantisation error; empty clusters have zeros."""
    got = with_assignment(dictionary, book).groupBy("cid").agg(F.count(F.lit(1)).alias("members"), F.sum("weight").alias("weight"), F.sum(F.col("weight") * F.col("dist")).alias("error"))
    every = dictionary.sparkSession.range(book.size).select(F.col("id").cast("int").alias("cid"))
    return every.join(got, "cid", "left").fillna(0)


@F.pandas_udf(T.DoubleType())
def warp_distance(a: pd.Series, b: pd.Series) -> pd.Series:
    """SQL function: warping distance of two arrays; null for null, null where one side only is empty."""
    out = np.full(len(a), np.nan)
    shapes: dict[tuple[int, int], list[int]] = {}
    for i, (x, y) in enumerate(zip(a, b)):
        if x is not None and y is not None and (len(x) == 0) == (len(y) == 0):
            shapes.setdefault((len(x), len(y)), []).append(i)
    for (n, _), rows in shapes.items():  # rows of equal lengths at once
        out[rows] = warp_rows(np.stack([a.iloc[i] for i in rows]), np.stack([b.iloc[i] for i in rows])) if n else 0.0
    return pd.Series(out, dtype="float64").where(~np.isnan(out), None)


def centre_mean(seg: Column, weight: Column, width: int) -> Column:
    """Weighted mean centre as an aggregate expression."""
    return F.array(*(F.sum(F.get(seg, F.lit(i)) * weight) / F.sum(weight) for i in range(width)))
