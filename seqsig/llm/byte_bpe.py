"""Byte-level BPE with a hierarchical-bitmap rank queue.

A pre-token is a doubly linked list of positions. Every adjacent pair that the
vocabulary can merge waits in the bucket of its rank; a two-level bitmap over
the ranks finds the lowest non-empty bucket with two find-first-set steps, and
entries whose pair has changed since are skipped when they surface. A merge is
O(1) queue work plus the bucket's heap, so a pre-token of a million bytes takes
n log n rather than n^2. The many short pre-tokens of a batch share one queue:
a bucket then holds the positions of all of them, and a round merges the
leftmost one of each pre-token at once.

Whole chunks of text (a white-space run and the characters up to the next one)
always split alike, so their ids are kept in a memo of bounded entries for the
length of a task. Null and empty texts have no ids; rows, repeated ones too, are
encoded each for itself; very long texts are encoded whole; an empty table gives
an empty result; ties of rank merge leftmost first.
"""

from __future__ import annotations

import base64
import hashlib
from heapq import heappop, heappush

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, functions as F

from . import common as C


class RankQueue:
    """Buckets per rank under a two-level bitmap; pops (rank, position), lowest rank first, then leftmost."""

    __slots__ = ("top", "words", "buckets")

    def __init__(self) -> None:
        self.top, self.words, self.buckets = 0, {}, {}

    def push(self, rank: int, at: int) -> None:
        heap = self.buckets.get(rank)
        if heap is None:
            self.buckets[rank] = [at]
            w = rank >> 10
            self.words[w] = self.words.get(w, 0) | 1 << (rank & 1023)
            self.top |= 1 << w
        else:
            heappush(heap, at)

    def pop(self) -> tuple[int, int] | None:
        if not self.top:
            return None
        w = (self.top & -self.top).bit_length() - 1
        bits = self.words[w]
        rank = w << 10 | (bits & -bits).bit_length() - 1
        heap = self.buckets[rank]
        at = heappop(heap)
        if not heap:
            del self.buckets[rank]
            bits &= bits - 1
            if bits:
                self.words[w] = bits
            else:
                del self.words[w]
                self.top &= self.top - 1
        return rank, at


class Ranks:
    """The two-level bitmap alone: a set of ranks with its least member."""

    __slots__ = ("top", "words")

    def __init__(self) -> None:
        self.top, self.words = 0, {}

    def add(self, rank: int) -> None:
        w = rank >> 10
        self.words[w] = self.words.get(w, 0) | 1 << (rank & 1023)
        self.top |= 1 << w

    def pop(self) -> int:
        w = (self.top & -self.top).bit_length() - 1
        bits = self.words[w]
        rank = w << 10 | (bits & -bits).bit_length() - 1
        bits &= bits - 1
        self.words[w] = bits
        if not bits:
            self.top &= self.top - 1
        return rank


NONE = 1 << 30


class Vocabulary:
    """Ranks of byte strings, as in a rank file: one base64 token and its rank a line."""

    def __init__(self, lines: bytes) -> None:
        self.ranks = {base64.b64decode(a): int(b) for a, b in (x.split() for x in lines.splitlines() if x.strip())}
        self.bytes_of = [b""] * (max(self.ranks.values()) + 1)
        for token, rank in self.ranks.items():
            self.bytes_of[rank] = token
        self.single = [self.ranks[bytes([i])] for i in range(256)]
        self.pairs: dict[tuple[int, int], int | None] = {}
        self.size = len(self.bytes_of)
        get = self.ranks.get
        made = sorted((x * self.size + y, r) for t, r in self.ranks.items() for i in range(1, len(t)) if (x := get(t[:i])) is not None and (y := get(t[i:])) is not None)
        self.pair_keys, self.pair_ranks = np.array([k for k, _ in made] or [-1], np.int64), np.array([r for _, r in made] or [NONE], np.int64)

    def ranks_of_pairs(self, a: np.ndarray, b: np.ndarray) -> np.ndarray:
        key = a * self.size + b
        at = np.searchsorted(self.pair_keys, key)
        at[at == len(self.pair_keys)] = 0
        return np.where(self.pair_keys[at] == key, self.pair_ranks[at], NONE)

    def merge_all(self, pieces: list[bytes]) -> list[bytes]:
        """Ids, as little-endian bytes, of many short pre-tokens under one rank queue."""
        if not pieces:
            return []
        size = np.array([len(p) for p in pieces])
        word = np.repeat(np.arange(len(pieces)), size)
        ids = np.array(self.single)[np.frombuffer(b"".join(pieces), np.uint8)]
        n = len(ids)
        last = np.cumsum(size) - 1
        after, before = np.arange(1, n + 1), np.arange(-1, n - 1)
        after[last] = -1
        before[last - size + 1] = -1
        alive = np.ones(n, bool)
        rank = np.full(n + 1, NONE)  # of the pair that starts at each place; the last cell stands for "none"
        rank[:n][after >= 0] = self.ranks_of_pairs(ids[:-1], ids[1:])[after[:-1] >= 0] if n > 1 else []
        waiting: dict[int, list[np.ndarray]] = {}
        queue = Ranks()

        def push(places: np.ndarray, ranks: np.ndarray) -> None:
            if len(places) > 1:
                order = np.argsort(ranks, kind="stable")
                places, ranks = places[order], ranks[order]
                cut = np.flatnonzero(ranks[1:] != ranks[:-1]) + 1
                parts, heads = np.split(places, cut) if len(cut) else [places], ranks[np.r_[0, cut]].tolist()
            else:
                parts, heads = [places], ranks.tolist()
            for r, part in zip(heads, parts):
                if r in waiting:
                    waiting[r].append(part)
                else:
                    waiting[r] = [part]
                    queue.add(r)

        start = np.flatnonzero(rank[:n] < NONE)
        if len(start):
            push(start, rank[start])
        while queue.top:
            r = queue.pop()
            parts = waiting.pop(r)
            at = parts[0] if len(parts) == 1 else np.unique(np.concatenate(parts))
            at = at[rank[at] == r]  # the others are stale
            if len(at) > 1:
                first = np.ones(len(at), bool)
                w = word[at]
                first[1:] = w[1:] != w[:-1]
                if not first.all():
                    push(at[~first], rank[at[~first]])
                    at = at[first]
            if not len(at):
                continue
            right = after[at]
            ids[at] = r
            alive[right] = False
            rank[right] = NONE
            far = after[right]
            after[at] = far
            near = before[at]
            have = far >= 0
            before[far[have]] = at[have]
            rank[at] = NONE
            left, mine = near[near >= 0], at[have]
            both = np.concatenate([left, mine])
            if len(both):
                new = self.ranks_of_pairs(ids[both], ids[after[both]])
                rank[both] = new
                some = new < NONE
                if some.any():
                    push(both[some], new[some])
        count = np.bincount(word[alive], minlength=len(pieces))
        whole, cut = ids[alive].astype("<u4").tobytes(), (np.cumsum(count) * 4).tolist()
        return [whole[a:b] for a, b in zip([0, *cut], cut)]

    def rank_of_pair(self, a: int, b: int) -> int | None:
        """Rank of the token that two tokens' bytes make together, if there is one."""
        key = (a, b)
        found = self.pairs.get(key, -1)
        if found == -1:
            found = self.ranks.get(self.bytes_of[a] + self.bytes_of[b])
            if len(self.pairs) < 50_000:
                self.pairs[key] = found
        return found

    def merge(self, piece: bytes) -> list[int]:
        """Ids of one pre-token."""
        whole = self.ranks.get(piece)
        if whole is not None:
            return [whole]
        single, pair = self.single, self.rank_of_pair
        ids = [single[b] for b in piece]
        n = len(ids)
        after, before = list(range(1, n + 1)), list(range(-1, n - 1))
        queue = RankQueue()
        for i in range(n - 1):
            r = pair(ids[i], ids[i + 1])
            if r is not None:
                queue.push(r, i)
        while (got := queue.pop()) is not None:
            rank, i = got
            j = after[i]
            if ids[i] < 0 or j >= n or pair(ids[i], ids[j]) != rank:
                continue  # stale
            ids[i], ids[j] = rank, -1
            k = after[i] = after[j]
            if k < n:
                before[k] = i
                r = pair(rank, ids[k])
                if r is not None:
                    queue.push(r, i)
            h = before[i]
            if h >= 0:
                r = pair(ids[h], rank)
                if r is not None:
                    queue.push(r, h)
        return [x for x in ids if x >= 0]


class Encoder:
    """Texts to little-endian unsigned 32-bit ids."""

    def __init__(self, lines: bytes, pattern: str, memo: int = 200_000, short: int = 64) -> None:
        self.vocabulary, self.pattern, self.most, self.short = Vocabulary(lines), regex.compile(pattern), memo, short
        self.memo: dict[str, bytes] = {}
        self.spaced = regex.compile(r"\s ")

    def chunks(self, text: str) -> list[str]:
        """The text cut before each space that follows something else than white space: there a pre-token always begins."""
        parts = text.split(" ")
        if self.spaced.search(text):
            whole, parts = parts, []
            for x in whole:
                if parts and (parts[-1] == "" or self.spaced.match(parts[-1][-1] + " ")):
                    parts[-1] += " " + x
                else:
                    parts.append(x)
        return parts

    def learn(self, chunks: set[str], first: bool) -> dict[str, bytes]:
        """Ids of chunks, without their leading space (first: they have none)."""
        lead = "" if first else " "
        split = {c: self.pattern.findall(lead + c) for c in chunks}
        known: dict[str, bytes] = {}
        ranks, batch = self.vocabulary.ranks, []
        for parts in split.values():
            for p in parts:
                if p not in known:
                    raw = p.encode()
                    whole = ranks.get(raw)
                    if whole is not None:
                        known[p] = whole.to_bytes(4, "little")
                    elif len(raw) <= self.short:
                        known[p] = b""
                        batch.append((p, raw))
                    else:
                        known[p] = np.array(self.vocabulary.merge(raw), "<u4").tobytes()
        for at in range(0, len(batch), 300_000):
            part = batch[at : at + 300_000]
            known.update(zip((p for p, _ in part), self.vocabulary.merge_all([raw for _, raw in part])))
        return {c: known[parts[0]] if len(parts) == 1 else b"".join(map(known.__getitem__, parts)) for c, parts in split.items()}

    def encode_all(self, texts: list[str]) -> list[bytes]:
        if len(self.memo) > self.most:
            self.memo.clear()
        split = [self.chunks(t) for t in texts]
        heads = self.learn({x[0] for x in split}, True)
        new: set[str] = set()
        for x in split:
            new.update(x[1:])
        known = self.memo
        new -= known.keys()
        # very long chunks are not kept beyond the batch
        known.update(self.learn(new, False))
        out = [b"".join([heads[x[0]], *map(known.__getitem__, x[1:])]) for x in split]
        for c in [c for c in new if len(c) > self.short]:
            del known[c]
        return out

    def encode(self, text: str) -> bytes:
        return self.encode_all([text])[0]

    def decode(self, ids: bytes) -> bytes:
        return b"".join(map(self.vocabulary.bytes_of.__getitem__, np.frombuffer(ids, "<u4").tolist()))


MADE = ("n_tokens", "ids", "ids_sha256", "decoded_sha256")


def encode_column(df: DataFrame, lines: bytes, pattern: str, text_col: str = "text", keep: list[str] | None = None, with_ids: bool = True) -> DataFrame:
    """df's columns `keep` plus n_tokens, ids (array<int>, optional), ids_sha256, decoded_sha256.

    `lines` is the rank file's content (a fixed vocabulary, under 1 MB), broadcast once. A column of df with one of
    the new names gives way to the new one; by default all others are kept.
    """
    keep = [c for c in (df.columns if keep is None else keep) if c not in MADE]
    shipped = df.sparkSession.sparkContext.broadcast(lines)
    key = hashlib.sha256(lines).digest()
    src = df.select(*keep, F.coalesce(F.col(text_col), F.lit("")).alias("__text"))
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in df.select(*keep).schema]
    schema = ", ".join([*fields, "n_tokens long", *["ids array<int>"] * with_ids, "ids_sha256 string", "decoded_sha256 string"])

    def run(batches):
        # one encoder a worker process: the vocabulary lives on between tasks, the memo does not
        enc = C.held("bpe", key, pattern, make=lambda: Encoder(shipped.value, pattern))
        try:
            yield from encoded(enc, batches)
        finally:
            enc.memo.clear()

    def encoded(enc, batches):
        for batch in (whole.slice(at, 750) for whole in batches for at in range(0, whole.num_rows, 750)):
            ids = enc.encode_all(batch.column(len(keep)).to_pylist())
            out = [batch.column(i) for i in range(len(keep))]
            out.append(pa.array([len(x) // 4 for x in ids], pa.int64()))
            if with_ids:
                out.append(pa.ListArray.from_arrays(pa.array(np.cumsum([0, *(len(x) // 4 for x in ids)]), pa.int32()), pa.array(np.frombuffer(b"".join(ids), "<i4"))))
            out.append(pa.array([hashlib.sha256(x).hexdigest() for x in ids], pa.string()))
            out.append(pa.array([hashlib.sha256(enc.decode(x)).hexdigest() for x in ids], pa.string()))
            yield pa.RecordBatch.from_arrays(out, names=[*keep, "n_tokens", *["ids"] * with_ids, "ids_sha256", "decoded_sha256"])

    return src.mapInArrow(C.lean(run, holds=True), schema)


def public_vocabulary(name: str = "byte_bpe_multi_50k.tiktoken") -> tuple[bytes, str]:
    from seqsig import _tokenizer_assets

    with open(_tokenizer_assets.path(name), "rb") as f:
        return f.read(), _tokenizer_assets.PATTERN
