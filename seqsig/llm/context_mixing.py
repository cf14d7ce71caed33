"""LM scoring by online logistic context mixing.

A text is the byte sequence of its lower-cased words, a space after each, and an
end mark. Bit by bit, five predictors with contexts of the last 0 to 4 bytes look
up hashed counts of zeros and ones; their log odds are mixed by weights that a
gate selects (the longest context seen, and how often each was), the weights
being learned online, predict first and update after, and an adaptive map
refines the result. All of it depends on a byte and the four before it only, so
the corpus is reduced to distinct five-byte strings: blocks send theirs with
training counts to owners (by a hash of the three bytes before the last). What
travels grows with the corpus; nothing is sampled or capped.

An owner has all strings of its contexts of three and four bytes, but not of the
shorter ones. Their counts are added up over the corpus first: blocks send
three-byte counts to one place for each byte before the last, which answers every
owner with its bytes after that byte and with the three-byte counts of those two
bytes that the owner's contexts end in. Then each owner learns online from all
training counts that it holds; the owners' weights, each by the number of its
observations, and their refinement counts are added up to one mixer for the
corpus, and with it the owners cost every string. Owners are numbered by the
bytes of all texts, so scores depend neither on blocks nor on files.

Everywhere an observation of a learned text is predicted without its own count:
in learning, in the costs of learned texts, and in the token predictors, so a
learned text is scored as if that one place had not been learned.

The same exchange carries each block's distinct words and brings back exact
corpus counts, for the unigram base and for two token predictors, all training
tokens and those seen after the same two words (hashed: 36 bits for the words,
28 for the token, so with V different words this predictor's sum may exceed one
by a share of V / 2^28). Each gives way to what lies below it, in the end to the
mixed bytes, with the weight of its number of different tokens against its
number of tokens, so the sum over all tokens stays one but for that.

Null text is empty (one end token). A null doc_id is never held out. Repeated
rows are learned as often as they come. Very long texts are read whole; ties need
no order. With no training text every probability is one half per bit, and the
base is that of an empty vocabulary. An empty table gives an empty result; other
columns, whatever their names, are ignored.
"""

from __future__ import annotations

from collections import Counter

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, functions as F

from . import common as C

ORDER = 4
HEAD = b"\n" * ORDER
OWN_BITS = np.uint64((1 << 28) - 1)
MULT = np.uint64(0x9E3779B97F4A7C15)
LEVELS = np.array([1, 2, 3, 5, 9, 20, 60, 200, 1000])  # seen counts are told apart at these
CLIP = 9.0


def sequences(texts: list[bytes]) -> list[list[bytes]]:
    return [t.translate(C.LOWER).split() for t in texts]


def _squash(x):
    return 1 / (1 + np.exp(-x))


class Mixer:
    """Bit predictors over one owner's strings. `keys` are distinct, `count` their training counts.

    low: (keys, counts) over the whole corpus for the lowest orders; without it, those of the strings. room: cells of a
    hashed table a string.
    """

    shape = (ORDER + 2, ORDER + 1, 2 * len(LEVELS) + 2)
    START = 0.3

    def __init__(self, keys: np.ndarray, count: np.ndarray, rate: float = 0.5, seed: int = 7, low: tuple = (), room: int = 8) -> None:
        self.keys, self.count = keys.astype(np.uint64), count.astype(np.float64)
        self.low = [(k.astype(np.uint64), c.astype(np.float64)) for k, c in low]
        self.bits = max(12, int(np.ceil(np.log2(max(1, len(keys), *(len(k) for k, _ in self.low)) * room))))
        self.w = np.full(self.shape, self.START)
        self.used = np.zeros(self.w.size)  # observations that moved each weight
        self.rate, self.seed = rate, seed
        self.tables = [self._table(b) for b in range(8)]
        self.apm = np.zeros((ORDER + 2, 65))

    def _slots(self, keys: np.ndarray, bit: int, order: int) -> np.ndarray:
        """Hash slot of (context of that order, bits of the last byte so far)."""
        node = (keys & np.uint64(255)) >> np.uint64(bit + 1) | np.uint64(1 << (7 - bit))
        context = (keys >> np.uint64(8)) & np.uint64((1 << 8 * order) - 1)
        h = (context * np.uint64(0xD6E8FEB86659FD93) + node) * MULT
        return ((h ^ (h >> np.uint64(29))) * MULT >> np.uint64(64 - self.bits)).astype(np.int64)

    def _table(self, bit: int):
        out = []
        for k in range(ORDER + 1):
            keys, count = self.low[k] if k < len(self.low) else (self.keys, self.count)
            one = ((keys >> np.uint64(bit)) & np.uint64(1)).astype(np.float64)
            at = self._slots(keys, bit, k)
            out.append((np.bincount(at, count, 1 << self.bits), np.bincount(at, count * one, 1 << self.bits)))
        return out

    def seen(self, pick: np.ndarray, bit: int):
        """For each order how often the string's context was seen and how often with a one; and the string's own bit."""
        keys = self.keys[pick]
        one = ((keys >> np.uint64(bit)) & np.uint64(1)).astype(np.float64)
        n, n1 = np.zeros((ORDER + 1, len(keys))), np.zeros((ORDER + 1, len(keys)))
        for k, (all_, ones) in enumerate(self.tables[bit]):
            at = self._slots(keys, bit, k)
            n[k], n1[k] = all_[at], ones[at]
        return n, n1, one

    @staticmethod
    def features(n: np.ndarray, n1: np.ndarray):
        """Log odds of each order, weight cells and gates."""
        sure = (n1 <= 0) | (n1 >= n)
        cell = 2 * np.searchsorted(LEVELS, n, "right") + sure
        gate = ((n > 0) * np.arange(1, ORDER + 2)[:, None]).max(0, initial=0)
        return np.log((n1 + 0.3) / (n - n1 + 0.3)), cell, gate

    def _mix(self, s, cell, gate):
        w = self.w[gate[None, :], np.arange(ORDER + 1)[:, None], cell]
        return np.clip((w * s).sum(0), -CLIP, CLIP)

    def learn(self, batch: int = 2048, passes: int = 2) -> None:
        """Online over all (string, bit) observations, weighted by their counts, in a fixed shuffled order."""
        g2 = np.full(self.w.size, 1e-3)
        order = np.random.default_rng(self.seed).permutation(np.flatnonzero(self.count > 0))
        size = max(1, min(batch, len(order) // 40))
        for turn in range(passes):
            for at in range(0, len(order), size):
                pick = order[at : at + size]
                weight = np.sqrt(self.count[pick])
                weight /= weight.sum()
                for bit in range(7, -1, -1):
                    n, n1, one = self.seen(pick, bit)
                    s, cell, gate = self.features(n - 1, n1 - one)
                    x = self._mix(s, cell, gate)
                    g = ((one - _squash(x)) * weight)[None, :] * s
                    flat = ((gate[None, :] * (ORDER + 1) + np.arange(ORDER + 1)[:, None]) * self.w.shape[2] + cell).ravel()
                    grad = np.bincount(flat, g.ravel(), self.w.size)
                    self.used += np.bincount(flat, minlength=self.w.size)
                    g2 += grad * grad
                    self.w += (self.rate / (1 + turn) * grad / np.sqrt(g2) * 0.1).reshape(self.w.shape)

    def refinement(self) -> np.ndarray:
        """(ones, observations, expected ones) by gate and mixed log odds, each observation without its own count."""
        out, every = np.zeros((3, self.apm.size)), np.flatnonzero(self.count > 0)
        for at in range(0, len(every), 1 << 15):
            pick = every[at : at + (1 << 15)]
            for bit in range(8):
                n, n1, one = self.seen(pick, bit)
                s, cell, gate = self.features(n - 1, n1 - one)
                x = self._mix(s, cell, gate)
                flat = gate * 65 + self._cell(x)
                for row, value in enumerate((one, np.ones_like(one), _squash(x))):
                    out[row] += np.bincount(flat, value * self.count[pick], self.apm.size)
        return out

    def refine(self, sums: np.ndarray) -> None:
        hit, tot, exp = sums
        odds = lambda v: np.log((v + 2) / (tot - v + 2))
        self.apm = np.where(tot > 20, np.clip(odds(hit) - odds(exp), -2, 2), 0).reshape(self.apm.shape)

    @staticmethod
    def _cell(x):
        return np.clip(np.round((x + CLIP) * (64 / (2 * CLIP))), 0, 64).astype(np.int64)

    def costs(self) -> np.ndarray:
        """log10 probability of each string's last byte after those before it: as it is, and without one count of the string (nan where it has none)."""
        out = np.zeros((2, len(self.keys)))
        for at in range(0, len(self.keys), 1 << 15):
            pick = np.arange(at, min(len(self.keys), at + (1 << 15)))
            known = self.count[pick] > 0
            for bit in range(8):
                n, n1, one = self.seen(pick, bit)
                for row, some, less in ((0, slice(None), 0), (1, known, 1)):
                    o = one[some]
                    s, cell, gate = self.features(n[:, some] - less, n1[:, some] - less * o)
                    x = self._mix(s, cell, gate)
                    x += self.apm[gate, self._cell(x)]
                    out[row, pick[some]] -= np.log1p(np.exp(np.where(o > 0, -x, x)))
            out[1, pick[~known]] = np.nan
        return (out / np.log(10)).astype(np.float32)


def _owner_of(context: np.ndarray, owners: int) -> np.ndarray:
    return ((context * MULT >> np.uint64(33)) % np.uint64(owners)).astype(np.int64)


def low_asked(keys: np.ndarray, count: np.ndarray) -> dict[int, bytes]:
    """By the byte before the last: training counts of (byte before it, last byte), and the two bytes before it."""
    a, b, c, d = ((keys >> np.uint64(s)) & np.uint64(255) for s in (24, 16, 8, 0))
    seen = count > 0
    three, at = np.unique((c << np.uint64(16) | b << np.uint64(8) | d)[seen], return_inverse=True)
    total = np.bincount(at, count[seen], len(three)).astype(np.uint32)
    context = np.unique(c << np.uint64(16) | a << np.uint64(8) | b)
    edge = np.arange(257, dtype=np.uint64) << np.uint64(16)
    x, y = np.searchsorted(three, edge), np.searchsorted(context, edge)
    return {o: C.pack(three[x[o] : x[o + 1]].astype(np.uint16), total[x[o] : x[o + 1]], context[y[o] : y[o + 1]].astype(np.uint16)) for o in range(256) if y[o + 1] > y[o]}


def low_answered(byte: int, bodies: list[bytes], owners: int) -> dict[int, bytes]:
    """For each owner: counts of all bytes after `byte`, and of (byte before it, last byte) where its contexts need them."""
    total, need = np.zeros(1 << 16, np.uint64), np.zeros(1 << 16, bool)
    for body in bodies:
        three, count, context = C.unpack(body)
        total[three] += count
        need[context] = True
    after = total.reshape(256, 256).sum(0, dtype=np.uint64)
    last = np.flatnonzero(after).astype(np.uint8)
    context = np.flatnonzero(need).astype(np.uint64)
    before = (context & np.uint64(255)).astype(np.int64)
    to = _owner_of(context << np.uint64(8) | np.uint64(byte), owners)
    order = np.argsort(to, kind="stable")
    cut = np.searchsorted(to[order], np.arange(owners + 1))
    out = {}
    for o in range(owners if len(last) else 0):
        b = np.unique(before[order[cut[o] : cut[o + 1]]])
        three = (b[:, None] << 8 | np.arange(256)).ravel()
        three = three[total[three] > 0]
        out[o] = C.pack(last, after[last], three.astype(np.uint16), total[three])
    return out


def low_counts(answers: list[tuple[int, bytes]]):
    """(keys, counts) of orders 0 to 2 from the (byte, answer) pairs of an owner."""
    zero, one, two = np.zeros(256, np.uint64), [(np.zeros(0, np.uint64),) * 2], [(np.zeros(0, np.uint64),) * 2]
    for byte, body in answers:
        last, after, three, count = C.unpack(body)
        zero[last] += after
        one.append((last.astype(np.uint64) | np.uint64(byte << 8), after))
        three = three.astype(np.uint64)
        two.append(((three >> np.uint64(8)) << np.uint64(16) | np.uint64(byte << 8) | three & np.uint64(255), count))
    return [(np.arange(256, dtype=np.uint64), zero), *(tuple(np.concatenate(x) for x in zip(*part)) for part in (one, two))]


class _Block:
    """Distinct strings and words of a block, in the order of their owners."""

    def __init__(self, table: pa.Table, owners: int) -> None:
        words = sequences(C.texts_of(table))
        held = np.array(table["held_out"].to_pylist(), bool)
        raw = [HEAD + (b" ".join(w) + b" \n" if w else b"\n") for w in words]
        sizes = np.array([len(r) for r in raw])
        a = np.frombuffer(b"".join(raw), np.uint8)
        gram = np.zeros(len(a) - ORDER, np.int64)
        for i in range(ORDER + 1):
            gram <<= 8
            gram |= a[i : len(a) - ORDER + i]
        start = np.cumsum(sizes) - sizes
        valid = np.ones(len(a), bool)
        for i in range(ORDER):
            valid[start + i] = False
        coded = pa.array(gram[valid[ORDER:]]).dictionary_encode()
        self.at, keys = coded.indices.to_numpy(), coded.dictionary.to_numpy().astype(np.uint64)
        self.sizes = sizes - ORDER
        count = np.bincount(self.at[np.repeat(~held, self.sizes)], minlength=len(keys))
        asked = np.bincount(self.at[np.repeat(held, self.sizes)], minlength=len(keys)) > 0
        context = (keys >> np.uint64(8)) & np.uint64(0xFFFFFF)
        to = _owner_of(context, owners)
        self.order = np.lexsort((keys, to))
        self.keys, self.count, self.asked = keys[self.order], count[self.order], asked[self.order]
        self.held = held
        self.cut = np.searchsorted(to[self.order], np.arange(owners + 1))
        # words and ends, in text order
        self.n_tokens = np.array([len(w) + 1 for w in words])
        flat = [x for w in words for x in (*w, b"\n")]
        coded = pa.array(flat, pa.binary()).dictionary_encode()
        self.word, self.words = coded.indices.to_numpy(), coded.dictionary.to_pylist()
        seen = np.bincount(self.word[np.repeat(~held, self.n_tokens)], minlength=len(self.words))
        h = np.fromiter(map(xxhash.xxh3_64_intdigest, self.words), np.uint64, len(self.words))
        # in the order of their hashes, whatever the order of the rows; words of one hash by their bytes
        self.by = np.argsort(h, kind="stable")
        if (h[self.by][1:] == h[self.by][:-1]).any():
            self.by = np.array(sorted(range(len(h)), key=lambda i: (int(h[i]), self.words[i])), np.int64)
        self.seen = seen[self.by]
        self.word_cut = np.searchsorted(C.range_owner(h[self.by], owners), np.arange(owners + 1))
        length = np.fromiter(map(len, self.words), np.int64, len(self.words)) + 1
        length[[i for i, w in enumerate(self.words) if w == b"\n"]] = 1
        self.token_size = length[self.word]
        # a token after two words: 36 bits of their hash, 28 bits of its own
        h = h[self.word]
        begin = np.cumsum(self.n_tokens) - self.n_tokens
        one, two = np.r_[np.uint64(1), h[:-1]], np.r_[np.uint64(1), np.uint64(1), h[:-2]][: len(h)]
        one[begin] = two[begin] = 1
        two[(begin + 1)[self.n_tokens > 1]] = 1
        context = one * MULT + two
        context = (context ^ (context >> np.uint64(31))) * np.uint64(0xD6E8FEB86659FD93)
        key = (context & ~OWN_BITS) | (h >> np.uint64(36))
        self.after, self.after_at = np.unique(key, return_inverse=True)
        self.after_count = np.bincount(self.after_at[np.repeat(~held, self.n_tokens)], minlength=len(self.after))
        self.after_cut = np.searchsorted(((self.after >> np.uint64(32)) * np.uint64(owners)) >> np.uint64(32), np.arange(owners + 1))


def _gaps(x: np.ndarray) -> np.ndarray:
    return np.diff(np.r_[np.uint64(0), x])


class _Asked:
    """What all blocks have sent to one owner."""

    def __init__(self, table: pa.Table) -> None:
        self.own, keys, counts, self.after, self.after_counts, self.vocabulary = [], [], [], [], [], Counter()
        for block, bucket, body in C.sent(table):
            gap, count, asked, words, seen, after, after_count = C.unpack(body)
            words = words.tobytes().split(b" ") if len(words) else []
            keys.append(np.cumsum(gap, dtype=np.uint64))
            counts.append(count)
            self.after.append(np.cumsum(after, dtype=np.uint64))
            self.after_counts.append(after_count)
            self.own.append((block, count, np.unpackbits(asked, count=len(count)).astype(bool), words, len(after)))
            for w, n in zip(words, seen.tolist()):
                if n:
                    self.vocabulary[w] += n
        self.keys, self.at = np.unique(np.concatenate(keys), return_inverse=True)
        self.counts = np.bincount(self.at, np.concatenate(counts), len(self.keys))

    def mixer(self, lows: list[tuple[int, bytes]], room: int) -> Mixer:
        return Mixer(self.keys, self.counts, low=low_counts(lows), room=room)


def pooled(w: np.ndarray, used: np.ndarray, sums: np.ndarray) -> bytes:
    """One mixer from the sums over owners of (weight * observations, observations) and of the refinement counts."""
    return C.pack(np.where(used > 0, w / np.maximum(used, 1), Mixer.START).round(9), sums.ravel().round(6))


def _successors(keys: list[np.ndarray], counts: list[np.ndarray]):
    """For each key sent: its count, that of its two words, and their different successors."""
    every, at = np.unique(np.concatenate(keys), return_inverse=True)
    own = np.bincount(at, np.concatenate(counts), len(every))
    context = every >> np.uint64(28)
    start = np.flatnonzero(np.r_[True, context[1:] != context[:-1]]) if len(every) else np.zeros(0, np.int64)
    size = np.diff(np.r_[start, len(every)])
    total = np.repeat(np.add.reduceat(own, start), size) if len(start) else own
    kinds = np.repeat(np.add.reduceat((own > 0).astype(np.int64), start), size) if len(start) else own
    return [x[at].astype(np.uint32) for x in (own, total, kinds)]


CELLS = int(np.prod(Mixer.shape))
MAP = 65 * (ORDER + 2)


def lm_scores(docs: DataFrame, held_out, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 4 << 20, owner_bytes: int = 4 << 20, owners: int | None = None, room: int = 8) -> DataFrame:
    """One row per row of docs: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, n_bytes, bits_per_byte.

    held_out: boolean Column over docs; the rows where it is true are scored but not learned from.
    owners: by default one for every owner_bytes of text, 8 at least. room: cells of a hashed table a string.
    """
    blocks = C.block_count(docs, block_bytes)
    text = F.coalesce(F.col(text_col), F.lit(""))
    if owners is None:
        owners = max(8, -(-(docs.agg(F.sum(F.octet_length(text))).first()[0] or 0) // owner_bytes))
    base = docs.select(
        F.pmod(F.xxhash64(F.col(id_col), text), F.lit(blocks)).cast("int").alias("block"), F.col(id_col).cast("long").alias("doc_id"),
        F.coalesce(held_out, F.lit(False)).alias("held_out"), text.alias("text"),
    )
    base = C.spread_blocks(C.squeezed(base), blocks)

    def first(table: pa.Table) -> pa.Table:
        b = _Block(table, owners)
        made = {}
        for o in range(owners):
            i, j = b.cut[o], b.cut[o + 1]
            x, y = b.word_cut[o], b.word_cut[o + 1]
            p, q = b.after_cut[o], b.after_cut[o + 1]
            # every owner is asked, if for its totals only
            made[o] = C.pack(
                _gaps(b.keys[i:j]), b.count[i:j].astype(np.uint32), np.packbits(b.asked[i:j]), b" ".join(b.words[w] for w in b.by[x:y]), b.seen[x:y].astype(np.uint32),
                _gaps(b.after[p:q]), b.after_count[p:q].astype(np.uint32),
            )
        made |= {owners + byte: body for byte, body in low_asked(b.keys, b.count).items()}
        return C.blobs(table["block"][0].as_py(), made)

    def low(table: pa.Table) -> pa.Table:
        byte = table["bucket"][0].as_py() - owners
        made = low_answered(byte, [body for *_, body in C.sent(table)], owners) if byte >= 0 else {}
        return C.blobs(byte, made)

    def learn(table: pa.Table, lows: pa.Table) -> pa.Table:
        if not table.num_rows or table["bucket"][0].as_py() >= owners:
            return pa.table({"cell": pa.array([], pa.int32()), "x": pa.array([], pa.float64()), "n": pa.array([], pa.float64())})
        model = _Asked(table).mixer([(byte, body) for byte, _, body in C.sent(lows)], room)
        model.learn()
        sums = model.refinement().ravel()
        x, n = np.r_[model.w.ravel() * model.used, sums], np.r_[model.used, sums]
        cell = np.flatnonzero(n)
        return pa.table({"cell": pa.array(cell, pa.int32()), "x": pa.array(x[cell]), "n": pa.array(n[cell])})

    def pool(table: pa.Table) -> pa.Table:
        x, n = np.zeros(CELLS + 3 * MAP), np.zeros(CELLS + 3 * MAP)
        cell = table["cell"].to_numpy()
        x[cell], n[cell] = table["x"].to_numpy(), table["n"].to_numpy()
        return C.blobs(-1, {0: pooled(x[:CELLS], n[:CELLS], x[CELLS:])})

    def owner(table: pa.Table, lows: pa.Table) -> pa.Table:
        if not table.num_rows or table["bucket"][0].as_py() >= owners:
            return C.replies(0, [])
        got, bucket = _Asked(table), table["bucket"][0].as_py()
        back = {byte: body for byte, _, body in C.sent(lows)}
        weights = back.pop(-1, None)
        model = got.mixer(sorted(back.items()), room)
        if weights:
            w, sums = C.unpack(weights)
            model.w = w.reshape(model.w.shape)
            model.refine(sums.reshape(3, -1))
        whole, less = model.costs()[:, got.at]
        follow = _successors(got.after, got.after_counts)
        totals = np.array([sum(got.vocabulary.values()), len(got.vocabulary)], np.int64)
        out, x, y = [], 0, 0
        for block, count, asked, words, m in got.own:
            n = len(count)
            known = np.array([got.vocabulary.get(w, 0) for w in words], np.uint32)
            out.append((block, C.pack(whole[x : x + n][asked], less[x : x + n][count > 0], known, *(f[y : y + m] for f in follow), totals)))
            x, y = x + n, y + m
        return C.replies(bucket, out)

    def last(table: pa.Table, back: pa.Table) -> pa.Table:
        b = _Block(table, owners)
        cost, known, follow, n, v = np.zeros((2, len(b.keys))), np.zeros(len(b.words)), np.zeros((3, len(b.after))), 0, 0
        for _, o, body in C.sent(back):
            whole, less, seen, *after, totals = C.unpack(body)
            at = np.arange(b.cut[o], b.cut[o + 1])
            cost[0, b.order[at[b.asked[at]]]] = whole
            cost[1, b.order[at[b.count[at] > 0]]] = less
            known[b.by[b.word_cut[o] : b.word_cut[o + 1]]] = seen
            follow[:, b.after_cut[o] : b.after_cut[o + 1]] = after
            n, v = n + int(totals[0]), v + int(totals[1])
        count = known[b.word]
        mixed = np.where(np.repeat(b.held, b.sizes), cost[0, b.at], cost[1, b.at])
        mixed = np.add.reduceat(mixed, np.cumsum(b.token_size) - b.token_size) * np.log(10)  # in logs: long words are spelt
        # a learned token is scored without its own count
        own, total, kinds = follow[:, b.after_at]
        less = np.repeat(~b.held, b.n_tokens).astype(np.float64)
        c, tokens, words = count - less, n - less, v - less * (count == 1)
        own, total, kinds = own - less, total - less, kinds - less * (own == 1)
        with np.errstate(divide="ignore"):
            mixed = np.where(tokens > 0, np.logaddexp(mixed + np.log(words), np.log(c)) - np.log(np.maximum(tokens + words, 1)), mixed)
            after = np.logaddexp(np.log(own), np.log(kinds) + mixed) - np.log(np.maximum(total + kinds, 1))
        mixed = np.where(total > 0, after, mixed) / np.log(10)
        begin = np.cumsum(b.n_tokens) - b.n_tokens
        base = np.add.reduceat(np.log10(count + 0.5), begin) - b.n_tokens * np.log10(n + 0.5 * (v + 1))
        return pa.table({
            "doc_id": table["doc_id"], "held_out": table["held_out"],
            "n_tokens": pa.array(b.n_tokens, pa.int64()), "n_known": pa.array(np.add.reduceat((count > 0).astype(np.int64), begin), pa.int64()),
            "train_tokens": pa.array([n] * len(base), pa.int64()), "base_score": pa.array(base), "score": pa.array(np.add.reduceat(mixed, begin)),
            "n_bytes": pa.array(b.sizes, pa.int64()),
        })

    asked = base.groupBy("block").applyInArrow(C.lean_group(first), C.BLOB)
    lows = asked.groupBy("bucket").applyInArrow(C.lean_group(low), C.BLOB)
    learned = asked.groupBy("bucket").cogroup(lows.groupBy("bucket")).applyInArrow(C.lean_pair(learn), "cell int, x double, n double")
    mixer = learned.groupBy("cell").agg(F.sum("x").alias("x"), F.sum("n").alias("n"))  # at most CELLS + 3 * MAP rows
    mixer = mixer.withColumn("one", F.lit(0)).groupBy("one").applyInArrow(pool, C.BLOB).select("block", F.explode(F.sequence(F.lit(0), F.lit(owners - 1))).alias("bucket"), "body")
    back = asked.groupBy("bucket").cogroup(lows.union(mixer).groupBy("bucket")).applyInArrow(C.lean_pair(owner), C.BLOB)
    out = C.answer(base, back, last, "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, n_bytes long")
    return out.withColumn("bits_per_byte", -F.col("score") / F.lit(float(np.log10(2))) / F.col("n_bytes"))
