"""N-gram Jaccard join by grouped prefixes.

A document's set holds its distinct word n-gram hashes (64 bits). All sets are
ordered by one global order, rarest first: a hashed count sketch over all
documents, then the hash. Two sets that reach the threshold share an element
within their prefixes. Documents with the same prefix and size collapse into one
group, which a block posts once. An element that a second group, or a second set
of the same group, holds stays; of each set that is left, one entry goes to the
owners of its shared elements. An owner first decides which of an element's
groups may meet, by size; their members then meet by an exact bound from a parity
signature, and by their whole sets in the end.

What is returned is connectivity, so copies need not become all pairs: identical
sets collapse first; each set is then verified against one leader, the least of
those that it meets; links that hold are contracted; next one pair of every two
components that meet is verified, then another one, and last every pair that
still crosses two components. No link between different components is lost, and
none is assumed. Only elements at which some pair met take part after the first
round. Pairs are dealt by their leader, so that in the first round a set travels
once as a member and a leader's set once a slice of its members of bounded bytes.

A set is empty for null, empty or white-space-only text, and links with nothing;
with fewer words than n the whole sequence is the one element. Rows with a null
doc_id take part like others, and get the least non-null id that they reach, or
null. Rows that share a doc_id are parts of one document and share its
component; repeated rows are one set. Very long texts are one set like others.
An empty table gives an empty result; other columns, whatever their names, are
ignored, and carried along by keep_one(). All members that share one element meet
in one task of its owner, some 200 bytes each; no set or text does.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from . import common as C
from .common import mix
from .graph import EDGE, components

SKETCH = 23
FILTER_BITS = (16, 28)
SLICES = 16
LEVELS = 5
ROUNDS = ("lead", "first", "second", "all")
SEEDS = (0x9E3779B97F4A7C15, 0xC2B2AE3D27D4EB4F)
MADE = "row long, k1 long, k2 long, doc_id long, fa long, fb long, n long, grp long, sig binary, shared array<long>"
MET = "a long, b long, n long, x long, y long, item long"


class _Hash(dict):
    def __missing__(self, word: bytes) -> int:
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def shingle_sets(texts: list[bytes], width: int) -> list[np.ndarray]:
    """Sorted distinct n-gram hashes of each text."""
    known, mult, out = _Hash(), np.uint64(0x9FB21C651E98DF25), []
    for text in texts:
        words = text.translate(C.LOWER).split()
        h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
        if len(h) >= width:
            s = np.full(len(h) - width + 1, width, np.uint64)
            for i in range(width):
                s = s * mult + h[i : len(h) - width + 1 + i]
        else:
            s = np.full(min(1, len(h)), len(h), np.uint64)
            for x in h:
                s = s * mult + x
        out.append(np.unique(mix(s)))
    return out


def sketch_slot(items: np.ndarray) -> np.ndarray:
    return (items >> np.uint64(64 - SKETCH)).astype(np.int64)


def least_overlap(total: np.ndarray, percent: int) -> np.ndarray:
    """Least |x & y| with 100 |x & y| >= percent |x | y|, for |x| + |y| = total."""
    return -(-percent * total // (100 + percent))


def level_of(n: np.ndarray) -> np.ndarray:
    """Signatures of level k have 256 * 2^k cells: about as many as a set has elements."""
    return np.searchsorted(250 << np.arange(LEVELS - 1), n)


def signature(items: np.ndarray) -> bytes:
    """Parity of the number of elements in each cell: |x ^ y| is at least the Hamming distance of two signatures of one level."""
    cells = 256 << int(level_of(np.array(len(items))))
    odd = np.bincount(((items >> np.uint64(11)) & np.uint64(cells - 1)).astype(np.int64), minlength=cells) & 1
    return np.packbits(odd.astype(np.uint8)).tobytes()


class Members:
    """Candidates at an owner: numbers, sizes, groups, components and signatures; compared by exact bounds."""

    def __init__(self, rep, n, grp, sig, comp) -> None:
        self.rep, self.n, self.grp, self.comp, self.level = rep, n, grp, comp, level_of(n)
        end = np.cumsum(4 << self.level)  # in words of 64 bits
        self.sig, self.row = [], np.zeros((LEVELS, len(n)), np.int64)
        for k in range(LEVELS):  # those of this level, and those of the next one folded to it: sets further apart in size do not meet
            own, next_ = np.flatnonzero(self.level == k), np.flatnonzero(self.level == k + 1)
            part = sig[(end[own] - (4 << k))[:, None] + np.arange(4 << k)].reshape(-1, 4 << k)
            wide = sig[(end[next_] - (8 << k))[:, None] + np.arange(8 << k)].reshape(-1, 2, 4 << k)
            self.sig.append(np.concatenate([part, wide[:, 0] ^ wide[:, 1]]))
            self.row[k, np.r_[own, next_]] = np.arange(len(own) + len(next_))

    def able(self, i: np.ndarray, j: np.ndarray, percent: int) -> np.ndarray:
        """Do members i and j pass the size bound and the signature bound?"""
        a, b = self.n[i], self.n[j]
        most = a + b - 2 * least_overlap(a + b, percent)  # of the symmetric difference
        ok = (100 * np.minimum(a, b) >= percent * np.maximum(a, b)) & (i != j)
        low, high = np.minimum(self.level[i], self.level[j]), np.maximum(self.level[i], self.level[j])
        for k in range(LEVELS):
            at = np.flatnonzero(ok & (low == k) & (high <= k + 1))
            if len(at):
                sig, row = self.sig[k], self.row[k]
                ok[at] = np.bitwise_count(sig[row[i[at]]] ^ sig[row[j[at]]]).sum(-1, dtype=np.int64) <= most[at]
        return ok


def _large(a: int, m: int, who: np.ndarray, members: Members, percent: int, lead: bool):
    """Pairs of postings of one long run: earlier members in growing slabs, group pairs before their members."""
    group, of = np.unique(members.grp[who[a : a + m]], return_inverse=True)
    size = np.zeros(len(group), np.int64)
    size[of] = members.n[who[a : a + m]]
    for at in range(1, m, 64):
        todo = np.arange(at, min(m, at + 64))
        low, step = 0, 64
        while len(todo) and low < todo[-1]:
            j = np.arange(low, min(low + step, int(todo[-1])))
            low, step = low + step, min(4 * step, 4096)
            x, y = size[of[todo]][:, None], size[of[j]][None, :]
            ok = (100 * np.minimum(x, y) >= percent * np.maximum(x, y)) & (j[None, :] < todo[:, None])
            if not lead:
                comp = members.comp[who[a : a + m]]
                ok &= comp[todo][:, None] != comp[j][None, :]
            x, y = np.nonzero(ok)
            p, q = todo[x], j[y]
            good = members.able(who[p + a], who[q + a], percent)
            p, q = p[good], q[good]
            if lead:
                p, head = np.unique(p, return_index=True)
                q = q[head]
                todo = todo[~np.isin(todo, p)]
            yield np.stack([q, p]) + a


def _edges(start: np.ndarray, size: np.ndarray, who: np.ndarray, members: Members, percent: int, lead: bool):
    """Pairs (i, j) of postings to verify, i before j within runs of one element; who: the member of each posting.

    A run is sorted by member. lead: j with the first that passes, besides others in short runs; else with every one of another component.
    """
    comp = members.comp[who]
    got = [np.zeros((2, 0), np.int64)]
    few = size <= 8
    s, z = start[few], size[few]
    for d in range(1, 8):
        runs = z > d
        if not runs.any():
            break
        first, count = s[runs], z[runs] - d
        i = np.repeat(first, count) + (np.arange(count.sum()) - np.repeat(np.cumsum(count) - count, count))
        if not lead:
            i = i[comp[i] != comp[i + d]]
        ok = members.able(who[i], who[i + d], percent)
        got.append(np.stack([i[ok], i[ok] + d]))
    for a, m in zip(start[~few].tolist(), size[~few].tolist()):
        if lead or (comp[a : a + m] != comp[a]).any():
            got += _large(a, m, who, members, percent, lead)
    return np.concatenate(got, 1)


def _postings(batches, owners: int, with_comp: bool):
    """Blobs for the owners of shared prefix elements: elements and members."""
    for batch in batches:
        made: dict[int, bytes] = {}
        comp = batch.column("comp").to_numpy(zero_copy_only=False) if with_comp else np.zeros(batch.num_rows, np.int64)
        lists = batch.column("shared")
        item = lists.flatten().to_numpy(zero_copy_only=False).view(np.uint64)
        at = np.repeat(np.arange(len(lists)), lists.value_lengths().to_numpy())
        to = (item % np.uint64(owners)).astype(np.int64)
        order = np.argsort(to, kind="stable")
        cut = np.searchsorted(to[order], np.arange(owners + 1))
        reps, sizes, grp, sig = batch.column("rep").to_numpy(), batch.column("n").to_numpy(), batch.column("grp").to_numpy(), batch.column("sig").to_pylist()
        for b in range(owners):
            pick = order[cut[b] : cut[b + 1]]
            if len(pick):
                who, local = np.unique(at[pick], return_inverse=True)
                made[b] = C.pack(item[pick], local.astype(np.int32), reps[who], sizes[who].astype(np.int32), grp[who], np.frombuffer(b"".join(sig[w] for w in who), np.uint64), comp[who] if with_comp else comp[:0])
        if made:
            yield from C.blobs(0, made).to_batches()


def meetings(cand: DataFrame, percent: int, mode: str = "lead", owner_bytes: int = 16 << 20) -> DataFrame:
    """MET rows: pairs (a, b), a < b, with the size n of b's set, and the two values (x, y) of which one pair a combination is wanted.

    'lead': x is b. 'first' and 'second': the components, of the column comp; 'all': the pair itself. In mode 'lead' there
    are also rows with an item: element at which some pair met, and one of its members a.
    """
    with_comp, lead = "comp" in cand.columns, mode == "lead"
    sent = F.size("shared")
    owners = int(max(16, (cand.agg(F.sum(sent * 12 + F.least(sent, F.lit(16)) * (F.octet_length("sig") + 32))).first()[0] or 0) // owner_bytes))

    def owner(table: pa.Table) -> pa.Table:
        parts, base = [[] for _ in range(7)], 0
        for _, _, body in C.sent(table):
            got = C.unpack(body)
            got[1] = got[1].astype(np.int64) + base
            base += len(got[2])
            for p, x in zip(parts, got):
                p.append(x)
        item, local, rep, n, grp, sig, comp = (np.concatenate(p) for p in parts)
        n = n.astype(np.int64)
        comp = comp if with_comp else np.zeros(len(rep), np.int64)
        order = np.lexsort((rep[local], item))
        item, local = item[order], local[order]
        start = np.flatnonzero(np.r_[True, item[1:] != item[:-1]])
        size = np.diff(np.r_[start, len(item)])
        start, size = start[size > 1], size[size > 1]
        p, q = _edges(start, size, local, Members(rep, n, grp, sig, comp), percent, lead)
        i, j = local[p], local[q]
        a, b = rep[i], rep[j]
        if lead:
            x, y = b, np.zeros(len(b), np.int64)
        elif mode == "all":
            x, y = a, b
        else:
            x, y = np.minimum(comp[i], comp[j]), np.maximum(comp[i], comp[j])
        order = np.lexsort((-b, -a, y, x) if mode == "second" else (b, a, y, x))
        a, b, n, x, y = (v[order] for v in (a, b, n[j], x, y))
        new = np.r_[True, (x[1:] != x[:-1]) | (y[1:] != y[:-1])] if len(x) else np.zeros(0, bool)
        met = [v[new] for v in (a, b, n, x, y)]
        live = np.zeros(0, np.int64)
        if lead:
            at = np.unique(np.searchsorted(start, p, "right") - 1)  # runs in which a pair met
            live = np.repeat(start[at] - np.cumsum(size[at]) + size[at], size[at]) + np.arange(size[at].sum())
        out = pa.table({k: pa.array(np.r_[v, np.zeros(len(live), np.int64)], pa.int64()) for k, v in zip("abnxy", met)})
        some = np.arange(len(met[0]) + len(live)) < len(met[0])
        item = pa.array(np.r_[np.zeros(len(met[0]), np.int64), item[live].view(np.int64)], pa.int64(), mask=some)
        whose = np.r_[met[0], rep[local[live]]]
        return out.set_column(0, "a", pa.array(whose, pa.int64())).append_column("item", item)

    posts = cand.mapInArrow(C.lean(lambda it: _postings(it, owners, with_comp)), C.BLOB)
    return posts.groupBy("bucket").applyInArrow(C.lean_group(owner), MET)


def wanted(met: DataFrame, mode: str) -> DataFrame:
    """One pair (a, b, n) of each combination that the owners have found."""
    pair = F.struct("a", "b", "n")
    return met.where("item IS NULL").groupBy("x", "y").agg((F.max if mode == "second" else F.min)(pair).alias("p")).select("p.*")


def id_filter(ids: DataFrame) -> bytes:
    """Bloom filter of the single column of ids: 16 bits an id, 2^28 (32 MB) at most; built by 16 owners.

    With more ids than that it lets more texts pass, which costs work and changes no result.
    """
    low, high = FILTER_BITS
    width = int(min(high, max(low, np.ceil(np.log2(16 * max(1, ids.count()))))))
    cut = width - 4

    def slots(batches):
        for batch in batches:
            h = mix(batch.column(0).to_numpy(zero_copy_only=False).astype(np.int64).view(np.uint64))
            at = np.unique(np.concatenate([(h >> np.uint64(64 - width)), (h & np.uint64((1 << width) - 1))]).astype(np.int64))
            made = {int(o): C.pack((at[at >> cut == o] & ((1 << cut) - 1)).astype(np.int32)) for o in np.unique(at >> cut)}
            yield from C.blobs(0, made).to_batches()

    def owner(table: pa.Table) -> pa.Table:
        bits = np.zeros(1 << cut, np.uint8)
        for _, bucket, body in C.sent(table):
            bits[C.unpack(body)[0]] = 1
        return C.replies(bucket, [(0, C.pack(np.packbits(bits)))])

    out = np.zeros((16, 1 << (cut - 3)), np.uint8)
    for r in ids.mapInArrow(slots, C.BLOB).groupBy("bucket").applyInArrow(owner, C.BLOB).collect():
        out[r["bucket"]] = C.unpack(r["body"])[0]
    return out.tobytes()


def in_filter(bits: np.ndarray, ids: np.ndarray) -> np.ndarray:
    h, width = mix(ids.astype(np.int64).view(np.uint64)), 3 + len(bits).bit_length() - 1
    ok = np.ones(len(ids), bool)
    for at in (h >> np.uint64(64 - width), h & np.uint64((1 << width) - 1)):
        at = at.astype(np.int64)
        ok &= (bits[at >> 3] >> (7 - (at & 7)).astype(np.uint8)) & 1 == 1
    return ok


def prints(s: np.ndarray) -> tuple[int, int]:
    """128 bits that name a set."""
    if not len(s):
        return 0, 0
    return int(mix(s + np.uint64(SEEDS[0])).sum(dtype=np.uint64).view(np.int64)), int(mix(s * np.uint64(SEEDS[1])).sum(dtype=np.uint64).view(np.int64))


def sets_of(docs: DataFrame, keys: DataFrame, width: int, id_col: str, text_col: str) -> DataFrame:
    """(fa, fb, items) of the rows whose k1 is in keys: texts are read again where they lie and all others dropped there."""
    shipped = docs.sparkSession.sparkContext.broadcast(id_filter(keys))
    src = docs.select(C.row_keys(id_col, text_col)[0].alias("k1"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))

    def run(batches):
        bits = np.frombuffer(shipped.value, np.uint8)
        for batch in batches:
            batch = batch.filter(pa.array(in_filter(bits, batch.column("k1").to_numpy(zero_copy_only=False))))
            for i in range(0, batch.num_rows, 512):
                sets = shingle_sets(batch.column("text").slice(i, 512).cast(pa.binary()).to_pylist(), width)
                names = np.array([prints(x) for x in sets], np.int64).reshape(-1, 2)
                yield pa.RecordBatch.from_arrays([pa.array(names[:, 0]), pa.array(names[:, 1]), pa.array([x.tobytes() for x in sets], pa.binary())], names=["fa", "fb", "items"])

    return src.mapInArrow(C.lean(run), "fa long, fb long, items binary")


def verified(pairs: DataFrame, ident: DataFrame, docs: DataFrame, width: int, percent: int, id_col: str, text_col: str, tile_bytes: int = 16 << 20) -> DataFrame:
    """The pairs (a, b) whose whole sets reach the threshold.

    A pair goes to the tile of its leader a, where that has more than a quarter of a tile's bytes in members to the
    tile of a slice of them; the number of tiles follows the bytes of the sets, so a tile's memory does not.
    """
    slices = pairs.groupBy("a").agg(F.ceil(F.sum("n") * 32 / tile_bytes).alias("slices"))
    held = C.materialise(pairs.join(slices, "a").select("a", "b", F.xxhash64("a", F.pmod(F.xxhash64("b"), "slices")).alias("at")), "held")
    need = held.select("at", F.col("a").alias("rep")).union(held.select("at", F.col("b").alias("rep"))).distinct().join(ident.select("rep", "fa", "fb", "k1", "n"), "rep")
    need = C.materialise(need, "need")
    tiles = max(6, -(-8 * (need.agg(F.sum("n")).first()[0] or 0) // tile_bytes))
    tile = F.pmod("at", F.lit(tiles)).alias("tile")
    sets = sets_of(docs, need.select("k1").distinct(), width, id_col, text_col)
    have = need.select(tile, "rep", "fa", "fb").distinct().join(sets, ["fa", "fb"]).select(F.col("tile").alias("of"), "rep", "items")

    def run(asked: pa.Table, have: pa.Table) -> pa.Table:
        own = {rep: np.frombuffer(raw, np.uint64) for rep, raw in zip(have["rep"].to_pylist(), have["items"].to_pylist())}
        keep = []
        for a, b in sorted(zip(asked["a"].to_pylist(), asked["b"].to_pylist())):
            x, y = own[a], own[b]
            k = len(np.intersect1d(x, y, assume_unique=True))
            if 100 * k >= percent * (len(x) + len(y) - k):
                keep.append((a, b))
        return pa.table({"a": pa.array([x[0] for x in keep], pa.int64()), "b": pa.array([x[1] for x in keep], pa.int64())})

    return held.select(tile, "a", "b").groupBy("tile").cogroup(have.groupBy("of")).applyInArrow(C.lean_pair(run), "a long, b long")


def count_sketch(docs: DataFrame, width: int, text_col: str = "text") -> bytes:
    """Documents by hash slot of their n-grams, over all documents: 2^23 counts whatever the input, so it may be broadcast."""
    cells = 1 << SKETCH
    src = docs.select(F.coalesce(F.col(text_col), F.lit("")).alias("text"))

    def local(batches):
        count = np.zeros(cells, np.uint32)
        for batch in batches:
            for i in range(0, batch.num_rows, 512):
                sets = shingle_sets(batch.slice(i, 512).column("text").cast(pa.binary()).to_pylist(), width)
                slots = sketch_slot(np.concatenate([*sets, np.zeros(0, np.uint64)]))
                np.add.at(count, slots, np.uint32(1))
        for out in C.blobs(0, {i: C.pack(part) for i, part in enumerate(np.split(count, SLICES))}).to_batches():
            yield out

    def total(table: pa.Table) -> pa.Table:
        add = sum(C.unpack(x)[0].astype(np.uint64) for x in table["body"].to_pylist())
        level = np.round(np.log2(add.astype(np.float64) + 1) * 8).astype(np.uint8)
        return C.replies(table["bucket"][0].as_py(), [(0, C.pack(level))])

    rows = src.mapInArrow(C.lean(local), C.BLOB).groupBy("bucket").applyInArrow(C.lean_group(total), C.BLOB).collect()  # 16 rows, 8 MB
    return b"".join(C.unpack(r["body"])[0].tobytes() for r in sorted(rows, key=lambda r: r["bucket"])) or bytes(cells)


def _classed(docs: DataFrame, width: int, percent: int, id_col: str, text_col: str, block_bytes: int) -> DataFrame:
    """(row, k1, k2, doc_id, n, comp, component_id) of every row of docs; comp names the component even without an id, null for empty sets."""
    spark = docs.sparkSession
    blocks = C.block_count(docs, block_bytes)
    owners = blocks
    shipped = spark.sparkContext.broadcast(count_sketch(docs, width, text_col))
    base = C.dealt(docs, blocks, id_col, text_col, keyed=True)

    def prefixes(sets):
        level = np.frombuffer(shipped.value, np.uint8)
        out = []
        for s in sets:
            take = len(s) - -(-percent * len(s) // 100) + 1 if len(s) else 0
            key = level[sketch_slot(s)]
            if take < len(s):
                edge = np.partition(key, take - 1)[take - 1]
                s_ = s[key <= edge]
                s = s_[np.argsort(key[key <= edge], kind="stable")][:take]  # ties by hash: s is sorted
            out.append(s[:take])
        return out

    def group_of(prefix, n):
        return int(mix(np.array([np.bitwise_xor.reduce(mix(prefix)) + np.uint64(n)], np.uint64))[0])

    def prepared(table):
        sets = shingle_sets(C.texts_of(table), width)
        pre = prefixes(sets)
        groups = np.array([group_of(p, len(s)) if len(s) else 0 for p, s in zip(pre, sets)], np.uint64)
        return sets, pre, groups

    def posts(sets, pre, groups):
        """One entry a distinct group: elements sorted by owner, and the group of each."""
        one = {int(g): p for g, p, s in zip(groups, pre, sets) if len(s)}
        keys = np.array(sorted(one), np.uint64)
        item = np.concatenate([*(one[int(k)] for k in keys), np.zeros(0, np.uint64)])
        at = np.repeat(np.arange(len(keys)), [len(one[int(k)]) for k in keys])
        to = (item % np.uint64(owners)).astype(np.int64)
        order = np.lexsort((item, to))
        return keys, item[order], at[order], np.searchsorted(to[order], np.arange(owners + 1))

    def first(table):
        sets, pre, groups = prepared(table)
        keys, item, at, cut = posts(sets, pre, groups)
        many = {int(g): set() for g in keys}
        for g, s in zip(groups.tolist(), sets):
            if len(s):
                many[g].add(s.tobytes() if len(many[g]) < 2 else b"")
        several = np.array([len(many[int(k)]) > 1 for k in keys], bool)
        made = {}
        for b in range(owners):
            i, j = cut[b], cut[b + 1]
            if j > i:
                x = item[i:j]
                made[b] = C.pack(np.diff(np.r_[np.uint64(0), x]), keys[at[i:j]].astype(np.uint32), several[at[i:j]])
        return C.blobs(table["block"][0].as_py(), made)

    def owner(table):
        own, parts = [], []
        for block, bucket, body in C.sent(table):
            gap, group, several = C.unpack(body)
            own.append((block, len(gap)))
            parts.append((np.cumsum(gap, dtype=np.uint64), group, several, np.full(len(gap), block)))
        item, group, several, block = (np.concatenate(x) for x in zip(*parts))
        order = np.lexsort((group, item))
        v = item[order]
        start = np.flatnonzero(np.r_[True, v[1:] != v[:-1]])
        size = np.diff(np.r_[start, len(v)])
        # two entries of one element mean two groups, or one group seen in two blocks (whose sets may differ)
        shared = np.empty(len(v), bool)
        shared[order] = np.repeat(size > 1, size)
        shared |= several
        cut = np.cumsum([0, *(n for _, n in own)])
        return C.replies(bucket, [(b, np.packbits(shared[i:j]).tobytes()) for (b, _), i, j in zip(own, cut, cut[1:])])

    def last(table, back):
        sets, pre, groups = prepared(table)
        keys, item, at, cut = posts(sets, pre, groups)
        flag = np.zeros(len(item), bool)
        for _, b, body in C.sent(back):
            i, j = cut[b], cut[b + 1]
            flag[i:j] = np.unpackbits(np.frombuffer(body, np.uint8), count=j - i)
        hits: dict[int, list] = {}
        order = np.argsort(at[flag], kind="stable")
        who, x = at[flag][order], item[flag][order]
        for i, g in enumerate(np.unique(who)):
            a, b = np.searchsorted(who, [g, g + 1])
            hits[int(keys[g])] = x[a:b].view(np.int64)
        rows = {k: [] for k in ("fa", "fb", "n", "grp", "sig", "shared")}
        seen = set()
        for s, g in zip(sets, groups.tolist()):
            fa, fb = prints(s)
            new = g in hits and (fa, fb) not in seen
            seen.add((fa, fb))
            for k, v in (("fa", fa), ("fb", fb), ("n", len(s)), ("grp", np.uint64(g).view(np.int64)), ("sig", signature(s) if new else None), ("shared", hits[g] if new else None)):
                rows[k].append(v)
        kinds = {"sig": pa.binary(), "shared": pa.list_(pa.int64())}
        return pa.table({"row": C.row_numbers(table), "k1": table["k1"], "k2": table["k2"], "doc_id": table["doc_id"]} | {k: pa.array(v, kinds.get(k, pa.int64())) for k, v in rows.items()})

    made = C.materialise(C.answer(base, C.ask(base, first, owner), last, MADE), "near")
    some = made.where("n > 0")
    ident = some.groupBy("fa", "fb").agg(F.min("row").alias("rep"), F.min_by("k1", "row").alias("k1"), F.max("n").alias("n"), F.min("doc_id").alias("doc"))
    ident = C.materialise(ident, "ident")
    one = made.where(F.col("sig").isNotNull()).groupBy("fa", "fb").agg(*(F.first(c).alias(c) for c in ("grp", "sig", "shared")))
    cand = C.materialise(one.join(ident.select("fa", "fb", "rep", "n"), ["fa", "fb"]).select("rep", "n", "grp", "sig", "shared"), "cand")
    met = C.materialise(meetings(cand, percent), "met")
    pairs = C.materialise(wanted(met, "lead"), "pairs")
    links, tried = _several(made, some, ident), pairs.select("a", "b")
    if not pairs.isEmpty():
        new = C.materialise(verified(pairs, ident, docs, width, percent, id_col, text_col), "links")
        links = new if links is None else links.union(new)
        # only elements at which a pair met can bring another one
        live = met.where("item IS NOT NULL").groupBy(F.col("a").alias("rep")).agg(F.collect_set("item").alias("shared"))
        cand = C.materialise(cand.drop("shared").join(live, "rep"), "cand")
    comp = components(spark.createDataFrame([], EDGE) if links is None else links)
    for mode in ROUNDS[1:] if not pairs.isEmpty() else ():  # after 'all', every pair that could cross the components found before has been verified
        named = cand.join(comp.withColumnRenamed("node", "rep"), "rep", "left").withColumn("comp", F.coalesce("component", "rep")).drop("component")
        pairs = C.materialise(wanted(meetings(named, percent, mode), mode).join(tried, ["a", "b"], "left_anti"), "pairs")
        if pairs.isEmpty():
            continue
        new = C.materialise(verified(pairs, ident, docs, width, percent, id_col, text_col), "links")
        tried = tried.union(pairs.select("a", "b"))
        if not new.isEmpty():
            links = links.union(new)
            comp = components(links)
    named = comp.join(ident.select(F.col("rep").alias("node"), "doc"), "node").groupBy("component").agg(F.min("doc").alias("least"))
    comp = comp.join(named, "component").withColumnRenamed("node", "rep")
    classes = ident.join(comp, "rep", "left").select("fa", "fb", F.coalesce("component", "rep").alias("comp"), F.when(F.col("component").isNull(), F.col("doc")).otherwise(F.col("least")).alias("component_id"))
    rows = some.select("row", "k1", "k2", "doc_id", "fa", "fb", "n").join(classes, ["fa", "fb"]).drop("fa", "fb")
    empty = made.where("n = 0").select("row", "k1", "k2", "doc_id", "n", F.lit(None).cast("long").alias("comp"), F.col("doc_id").alias("component_id"))
    return rows.select(empty.columns).union(empty)


def _several(made: DataFrame, some: DataFrame, ident: DataFrame) -> DataFrame | None:
    """Edges between the sets of ids that repeat with different texts; None where there are none."""
    twice = some.where("doc_id IS NOT NULL").groupBy("doc_id").agg(*(f(c).alias(f"{f.__name__}_{c}") for c in ("fa", "fb") for f in (F.min, F.max))).where("min_fa <> max_fa OR min_fb <> max_fb")
    twice = C.materialise(twice.select("doc_id"), "twice")
    if twice.isEmpty():
        return None
    held = C.materialise(some.join(C.small(twice), "doc_id").select("doc_id", "fa", "fb").distinct().join(ident.select("fa", "fb", "rep"), ["fa", "fb"]).select("doc_id", "rep"), "twice")
    return held.join(held.groupBy("doc_id").agg(F.min("rep").alias("a")), "doc_id").select("a", F.col("rep").alias("b")).where("a < b")


def near_components(docs: DataFrame, width: int = 4, percent: int = 85, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 4 << 20) -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id."""
    rows = C.materialise(_classed(docs, width, percent, id_col, text_col, block_bytes).select("doc_id", "n", "comp", "component_id"), "classed")
    # an empty row of an id that other rows hold with words has their component
    both = C.materialise(rows.where("doc_id IS NOT NULL").groupBy("doc_id").agg(F.min("n").alias("n"), F.max("comp").alias("comp"), F.min_by("component_id", F.col("n") == 0).alias("of")).where("n = 0 AND comp IS NOT NULL").select("doc_id", "of"), "both")
    rows = rows.select("doc_id", F.col("n").alias("n_shingles"), "component_id")
    if both.isEmpty():
        return rows
    return rows.join(C.small(both), "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("of", "component_id").alias("component_id"))


def keep_one(docs: DataFrame, width: int = 5, percent: int = 80, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 4 << 20) -> DataFrame:
    """The rows of docs that stay: of each component one row, of the least doc_id (null last). Rows with an empty set all stay."""
    rows = C.materialise(_classed(docs, width, percent, id_col, text_col, block_bytes).where("comp IS NOT NULL"), "classed")
    best = rows.groupBy("comp").agg(F.min_by("row", F.struct(F.col("doc_id").isNull().alias("none"), "doc_id", "row")).alias("stays"), F.count(F.lit(1)).alias("m")).where("m > 1")
    marked = rows.join(best, "comp").select("k1", "k2", (F.col("row") == F.col("stays")).alias("kept"))
    return C.keep_rows(docs, marked, id_col, text_col)
