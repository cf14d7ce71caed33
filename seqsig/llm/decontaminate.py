"""Benchmark decontamination by pigeonhole edit matching.

A test item of length L may occur in a document with up to k = floor(rate * L)
edits. Cut into k + 1 pieces, at least one piece then occurs unchanged: all
pieces of all items are searched at once (the first eight bytes of each piece in
a hashed table over every text offset, then an Aho-Corasick automaton over the
few texts that hold a piece), every hit gives the stretch in which the item would lie, and Myers' bit-parallel
recurrence finds the least edit distance of the item to any part of it.

Texts and items are compared in lower case with white-space runs as one space.
Null and empty items, and items without an id, are skipped; null texts match
nothing; repeated rows and items match each for itself, an item that occurs more
than once in a text by its best place, of equally good ones the first; whole
texts are searched, whatever their length. Empty tables give no matches, and a
filter that keeps all rows. Other columns, whatever their names, are ignored, and
carried along by drop_leaks(). Items are taken in blocks of bounded size, so a
broadcast automaton has a proven bound; there is one pass over the texts a block.
"""

from __future__ import annotations

import hashlib
import math
import pickle
from collections import defaultdict

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, functions as F

from . import common as C

SLOTS = 20
HIT = "item_id long, distance int, allowed int, start long, stop long"


def normalise(text: str | None) -> str:
    return " ".join((text or "").split()).lower()


def pieces(length: int, parts: int) -> list[tuple[int, int]]:
    """Start and stop of nearly equal parts."""
    cut = [i * length // parts for i in range(parts + 1)]
    return [(a, b) for a, b in zip(cut, cut[1:]) if b > a]


class Item:
    __slots__ = ("id", "text", "k", "peq")

    def __init__(self, item_id: int, text: str, rate: float) -> None:
        self.id, self.text, self.k = item_id, text, int(rate * len(text))
        self.peq: dict[str, int] = defaultdict(int)
        for i, ch in enumerate(text):
            self.peq[ch] |= 1 << i

    def best(self, text: str) -> tuple[int, int]:
        """Least edit distance of the item to a substring of text, and where that first ends (exclusive)."""
        at = text.find(self.text)
        if at >= 0:
            return 0, at + len(self.text)
        m = len(self.text)
        full, last, peq = (1 << m) - 1, 1 << (m - 1), self.peq
        pv, mv, score, best, end = full, 0, m, m, 0
        for j, ch in enumerate(text):
            eq = peq.get(ch, 0)
            xv = eq | mv
            xh = (((eq & pv) + pv) ^ pv) | eq
            ph = mv | (full & ~(xh | pv))
            mh = pv & xh
            if ph & last:
                score += 1
            elif mh & last:
                score -= 1
                if score < best:
                    best, end = score, j + 1
            ph = ph << 1 & full
            pv = (mh << 1 & full) | (full & ~(xv | ph))
            mv = ph & xv
        return best, end


    def length(self, text: str, dist: int) -> int:
        """How long the shortest end of text is whose edit distance to the item is dist."""
        m, peq = len(self.text), defaultdict(int)
        for i, ch in enumerate(reversed(self.text)):
            peq[ch] |= 1 << i
        full, last, pv, mv, score = (1 << m) - 1, 1 << (m - 1), (1 << m) - 1, 0, m
        for j, ch in enumerate(reversed(text)):
            if score == dist:
                return j
            eq = peq.get(ch, 0)
            xv = eq | mv
            xh = (((eq & pv) + pv) ^ pv) | eq
            ph, mh = mv | (full & ~(xh | pv)), pv & xh
            score += 1 if ph & last else -1 if mh & last else 0
            ph = (ph << 1 | 1) & full  # the text's end is fixed: skipping it costs
            pv, mv = (mh << 1 & full) | (full & ~(xv | ph)), ph & xv
        return len(text)


class Matcher:
    def __init__(self, items: list[tuple[int, str]], rate: float) -> None:
        made = (Item(i, n, rate) for i, t in items if (n := normalise(t)))
        self.items = list(made)
        found: dict[str, list[tuple[int, int]]] = defaultdict(list)
        for at, item in enumerate(self.items):
            for a, b in pieces(len(item.text), item.k + 1):
                found[item.text[a:b]].append((at, a))
        self.auto = ahocorasick.Automaton()
        for piece, where in found.items():
            self.auto.add_word(piece, (len(piece), where))
        if found:
            self.auto.make_automaton()
        self.short = [p.encode() for p in found if len(p.encode()) < 8]
        self.heads: dict[bytes, list[bytes]] = defaultdict(list)
        for p in (p.encode() for p in found):
            if len(p) >= 8:
                self.heads[p[:8]].append(p)
        self.table = np.zeros(1 << SLOTS, bool)
        if self.heads:
            self.table[self.slots(np.frombuffer(b"".join(self.heads), "<u8"))] = True

    @staticmethod
    def slots(windows: np.ndarray) -> np.ndarray:
        return ((windows * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - SLOTS)).astype(np.int64)

    def suspects(self, texts: list[str]) -> list[int]:
        """Texts (normalised) in which some piece occurs."""
        raw = [t.encode() for t in texts]
        sizes = np.array([len(r) + 1 for r in raw])
        start = np.cumsum(sizes) - sizes
        buf = b"\x00".join(raw) + b"\x00" * 8
        found = {i for i, r in enumerate(raw) if any(p in r for p in self.short)} if self.short else set()
        for shift in range(8 if self.heads else 0):
            windows = np.frombuffer(buf, "<u8", (len(buf) - shift) // 8, shift)
            hits = np.flatnonzero(self.table[self.slots(windows)])
            for at, i in zip((hits * 8 + shift).tolist(), (np.searchsorted(start, hits * 8 + shift, "right") - 1).tolist()):
                if i not in found and any(buf.startswith(p, at) for p in self.heads.get(buf[at : at + 8], ())):
                    found.add(i)
        return sorted(found)

    def matches(self, text: str) -> list[tuple[int, int, int, int, int]]:
        """(item, distance, allowed, start, stop) of the best place of every item that occurs in a normalised text."""
        seen: dict[int, set[int]] = {}
        for end, (size, where) in self.auto.iter(text):
            for at, offset in where:
                seen.setdefault(at, set()).add(end - size + 1 - offset)
        out = []
        for at, diagonals in seen.items():
            item = self.items[at]
            m, k, best = len(item.text), item.k, None
            low = high = None
            for d in [*sorted(diagonals), None]:
                a, b = (max(0, d - k), min(len(text), d + m + k)) if d is not None else (None, None)
                if low is not None and (d is None or a > high):
                    dist, end = item.best(text[low:high])
                    if dist <= k and (best is None or dist < best[1]):
                        best = (item.id, dist, k, low + end - item.length(text[low : low + end], dist), low + end)
                    low = None
                if d is not None:
                    low, high = (a, b) if low is None else (low, max(high, b))
            if best:
                out.append(best)
        return sorted(out)


def matcher(blob: bytes) -> Matcher:
    return C.held("leaks", hashlib.sha256(blob).digest(), make=lambda: Matcher(*pickle.loads(blob)))


def item_blocks(items: DataFrame, rate: float, item_id: str, item_text: str, block_bytes: int) -> list:
    """Broadcasts of (items, rate); each holds about block_bytes of item text at most."""
    test = items.select(F.col(item_id).cast("long").alias("i"), F.col(item_text).alias("t")).where(F.col("t").isNotNull() & F.col(item_id).isNotNull())
    parts = max(1, math.ceil(test.agg(F.coalesce(F.sum(F.octet_length("t")), F.lit(0))).first()[0] / block_bytes))
    out = []
    for part in range(parts):
        rows = test.where(F.pmod(F.xxhash64("i", "t"), F.lit(parts)) == part).distinct().collect()
        out.append(items.sparkSession.sparkContext.broadcast(pickle.dumps((sorted((r["i"], r["t"]) for r in rows), rate))))
    return out


def sliced(batches, rows: int = 2000):
    """The same rows in smaller batches, as several copies of a batch's text are held at once."""
    for batch in batches:
        for at in range(0, batch.num_rows, rows):
            yield batch.slice(at, rows)


def find_leaks(docs: DataFrame, items: DataFrame, rate: float = 0.07, id_col="doc_id", text_col="text", item_id="item_id", item_text="text", block_bytes: int = 8 << 20) -> DataFrame:
    """One row per document and item that occurs in it: doc_id, item_id, distance, allowed, start, stop (in the normalised text)."""
    src = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("text")).where(F.col(text_col).isNotNull())
    kinds = [pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.int64(), pa.int64()]
    out = None
    for shipped in item_blocks(items, rate, item_id, item_text, block_bytes):

        def run(batches, shipped=shipped):
            m = matcher(shipped.value)
            for batch in sliced(batches):
                ids, texts = batch.column("doc_id").to_pylist(), [normalise(t) for t in batch.column("text").to_pylist()]
                got = [(ids[i], *hit) for i in m.suspects(texts) for hit in m.matches(texts[i])]
                cols = list(zip(*got)) if got else [[]] * 6
                yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(cols, kinds)], names=["doc_id", *(x.split()[0] for x in HIT.split(", "))])

        found = src.mapInArrow(C.lean(run, holds=True), f"doc_id long, {HIT}")
        out = found if out is None else out.union(found)
    return out


def drop_leaks(docs: DataFrame, items: DataFrame, rate: float = 0.07, text_col="text", item_id="item_id", item_text="text", block_bytes: int = 8 << 20) -> DataFrame:
    """The rows of docs in which no item occurs; all columns stay. A filter: nothing is shuffled."""
    at = docs.columns.index(text_col)
    for shipped in item_blocks(items, rate, item_id, item_text, block_bytes):

        def run(batches, shipped=shipped):
            m = matcher(shipped.value)
            for batch in sliced(batches):
                texts = [normalise(t) for t in batch.column(at).to_pylist()]
                bad = {i for i in m.suspects(texts) if m.matches(texts[i])}
                yield batch.filter(pa.array([i not in bad for i in range(len(texts))]))

        docs = docs.mapInArrow(C.lean(run, holds=True), docs.schema)
    return docs
