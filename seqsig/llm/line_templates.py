"""Line dedup with a fixed-depth log-template tree.

A line's tokens (white space) that hold a digit are variable fields, `<*>`. The
tree has fixed depth: token count, then the first `depth` tokens. In a leaf,
lines that agree with a seed line in at least `alike` of their positions share a
template, whose disagreeing positions become `<*>`; seeds are taken by number of
documents, then by text, so the outcome does not depend on arrival order. Lines
of templates that occur in at least `least_docs` documents are dropped from all
of them; blank lines stay. A line of up to `depth` tokens is a leaf of its own, so
short lines share a template only where all their tokens agree; shorter ones
that are fields only agree by their text, so different numbers are not one line.

A template lives in one leaf, so only leaves seen in `least_docs` documents
matter: blocks first exchange leaf counts, then send the distinct generalised
lines of the leaves that remain, with document counts (corrected where one
document holds several lines of a leaf, so a template's support is exact). A
line that a third of all documents hold is one entry a block.

Null text is empty; texts without a dropped line come back unchanged; a line end
is \\n, and a \\r before it belongs to the line's white space. Repeated rows are
documents of their own; ties of frequency go by text; very long texts and lines
are read whole. An empty table gives an empty result; other columns, whatever
their names, are ignored. All different lines of one leaf meet in one task.
"""

from __future__ import annotations

import hashlib
import re

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame

from . import common as C

DIGIT = re.compile(rb"\d")
FIELD = b"<*>"


def generalised(line: bytes) -> list[bytes]:
    parts = line.split()
    return [FIELD if DIGIT.search(p) else p for p in parts] if DIGIT.search(line) else parts


def leaf_of(tokens: list[bytes], depth: int) -> int:
    return xxhash.xxh3_64_intdigest(b"\x00".join([str(len(tokens)).encode(), *tokens[:depth]]))


def cluster(lines: list[bytes], docs: list[int], shared: list[list[int]], alike: float) -> list[tuple[list[int], bytes, int]]:
    """Templates of a leaf: (members, template, documents). shared: line sets of documents that hold several lines."""
    order = sorted(range(len(lines)), key=lambda i: (-docs[i], lines[i]))
    tokens = [lines[i].split(b" ") for i in order]
    ids: dict[bytes, int] = {}
    table = np.array([[ids.setdefault(t, len(ids)) for t in row] for row in tokens], np.int32)
    left, out = np.arange(len(order)), []
    while len(left):
        same = (table[left] == table[left[0]]).mean(1) >= alike
        took, left = left[same], left[~same]
        fixed = (table[took] == table[took[0]]).all(0)
        members = [order[i] for i in took]
        inside = set(members)
        support = sum(docs[i] for i in members) - sum(max(0, len(inside.intersection(s)) - 1) for s in shared)
        out.append((members, b" ".join(t if f else FIELD for t, f in zip(tokens[took[0]], fixed)), support))
    return out


def _lines(texts: list[bytes], depth: int, least_tokens: int):
    """For each text: (leaf, generalised line) of its lines, None for those left alone."""
    memo: dict[bytes, tuple[int, bytes] | None] = {}
    out = []
    for text in texts:
        row = []
        for line in text.split(b"\n"):
            got = memo.get(line, 0)
            if got == 0:
                tokens = generalised(line)
                if len(tokens) < depth and all(t == FIELD for t in tokens):
                    tokens = line.split()
                got = (leaf_of(tokens, depth), b" ".join(tokens)) if len(tokens) >= least_tokens else None
                if len(memo) < 200_000:
                    memo[line] = got
            row.append(got)
        out.append(row)
    return out


def drop_templates(docs: DataFrame, finish, schema: str, least_docs: int = 5, depth: int = 3, alike: float = 0.7, least_tokens: int = 1, id_col: str = "doc_id", text_col: str = "text", block_bytes: int = 4 << 20) -> DataFrame:
    """`finish(doc_ids, texts, kept lines of each)` for every block."""
    blocks = C.block_count(docs, block_bytes)
    owners = blocks
    base = C.dealt(docs, blocks, id_col, text_col)
    lines_of = lambda table: _lines(C.texts_of(table), depth, least_tokens)

    def leaves(table: pa.Table) -> pa.Table:
        seen: dict[int, int] = {}
        for row in lines_of(table):
            for leaf in {x[0] for x in row if x}:
                seen[leaf] = seen.get(leaf, 0) + 1
        keys = np.array(sorted(seen), np.uint64)
        count = np.array([seen[int(k)] for k in keys], np.uint32)
        cut = np.searchsorted(C.range_owner(keys, owners), np.arange(owners + 1))
        return C.blobs(table["block"][0].as_py(), {o: C.pack(np.diff(np.r_[np.uint64(0), keys[i:j]]), count[i:j]) for o, (i, j) in enumerate(zip(cut, cut[1:])) if j > i})

    def frequent(table: pa.Table) -> pa.Table:
        got = [(block, bucket, *C.unpack(body)) for block, bucket, body in C.sent(table)]
        keys = [np.cumsum(x[2], dtype=np.uint64) for x in got]
        _, at = np.unique(np.concatenate(keys), return_inverse=True)
        many = (np.bincount(at, np.concatenate([x[3] for x in got])) >= least_docs)[at]
        cut = np.cumsum([0, *map(len, keys)])
        return C.replies(got[0][1], [(x[0], C.pack(k[many[i:j]])) for x, k, i, j in zip(got, keys, cut, cut[1:]) if many[i:j].any()])

    def candidates(table: pa.Table, back: pa.Table) -> pa.Table:
        if not table.num_rows:
            return C.blobs(0, {})
        keep = set(np.concatenate([np.zeros(0, np.uint64), *(C.unpack(b)[0] for _, _, b in C.sent(back))]).tolist())
        count: dict[tuple[int, bytes], int] = {}
        multi: dict[int, list[list[bytes]]] = {}
        for row in lines_of(table):
            mine: dict[int, set[bytes]] = {}
            for x in row:
                if x and x[0] in keep:
                    mine.setdefault(x[0], set()).add(x[1])
            for leaf, lines in mine.items():
                for line in lines:
                    count[leaf, line] = count.get((leaf, line), 0) + 1
                if len(lines) > 1:
                    multi.setdefault(leaf, []).append(sorted(lines))
        keys = sorted(count)
        number = {k: i for i, k in enumerate(keys)}
        leaf = np.array([k[0] for k in keys], np.uint64)
        cut = np.searchsorted(C.range_owner(leaf, owners), np.arange(owners + 1))
        made = {}
        for o, (i, j) in enumerate(zip(cut.tolist(), cut[1:].tolist())):
            if j > i:
                own = sorted(set(leaf[i:j].tolist()))
                sets = [[number[x, line] - i for line in s] for x in own for s in multi.get(x, ())]
                made[o] = C.pack(leaf[i:j], b"\n".join(k[1] for k in keys[i:j]), np.array([count[k] for k in keys[i:j]], np.uint32), np.array([len(s) for s in sets], np.int32), np.array([x for s in sets for x in s], np.int32))
        return C.blobs(table["block"][0].as_py(), made)

    def templates(table: pa.Table) -> pa.Table:
        tree: dict[int, dict[bytes, int]] = {}
        sets: dict[int, list[list[bytes]]] = {}
        own = []
        for block, bucket, body in C.sent(table):
            leaf, text, count, sizes, members = C.unpack(body)
            lines = text.tobytes().split(b"\n")
            own.append((block, leaf.tolist(), lines))
            for x, line, n in zip(own[-1][1], lines, count.tolist()):
                at = tree.setdefault(x, {})
                at[line] = at.get(line, 0) + n
            begin = 0
            for n in sizes.tolist():
                pick = members[begin : begin + n].tolist()
                sets.setdefault(own[-1][1][pick[0]], []).append([lines[i] for i in pick])
                begin += n
        drop: set[tuple[int, bytes]] = set()
        for x, lines in tree.items():
            if sum(lines.values()) < least_docs:
                continue
            names = list(lines)
            number = {line: i for i, line in enumerate(names)}
            for members, _, support in cluster(names, [lines[n] for n in names], [[number[y] for y in s] for s in sets.get(x, ())], alike):
                if support >= least_docs:
                    drop.update((x, names[i]) for i in members)
        out = []
        for block, leaf, lines in own:
            gone = [line for x, line in zip(leaf, lines) if (x, line) in drop]
            if gone:
                out.append((block, C.pack(b"\n".join(gone))))
        return C.replies(bucket, out)

    def last(table: pa.Table, back: pa.Table) -> pa.Table:
        gone = {line for _, _, body in C.sent(back) for line in C.unpack(body)[0].tobytes().split(b"\n")}
        texts = C.texts_of(table)
        kept = [[line for line, x in zip(text.split(b"\n"), row) if not (x and x[1] in gone)] for text, row in zip(texts, lines_of(table))]
        return finish(table["doc_id"], texts, kept)

    sent = C.answer(base, C.ask(base, leaves, frequent), candidates, C.BLOB)
    return C.answer(base, sent.groupBy("bucket").applyInArrow(C.lean_group(templates), C.BLOB), last, schema)


def without_templates(docs: DataFrame, **options) -> DataFrame:
    """doc_id, text without recurring lines, n_dropped."""

    def finish(ids, texts, kept):
        return pa.table({"doc_id": ids, "text": pa.array([b"\n".join(k).decode() for k in kept], pa.string()), "n_dropped": pa.array([t.count(b"\n") + 1 - len(k) for t, k in zip(texts, kept)], pa.int64())})

    return drop_templates(docs, finish, "doc_id long, text string, n_dropped long", **options)


def template_digests(docs: DataFrame, **options) -> DataFrame:
    """doc_id, n_lines, n_dropped, kept_sha256 of the remaining text."""

    def finish(ids, texts, kept):
        lines = [t.count(b"\n") + 1 for t in texts]
        return pa.table({"doc_id": ids, "n_lines": pa.array(lines, pa.int64()), "n_dropped": pa.array([n - len(k) for n, k in zip(lines, kept)], pa.int64()), "kept_sha256": pa.array([hashlib.sha256(b"\n".join(k)).hexdigest() for k in kept], pa.string())})

    return drop_templates(docs, finish, "doc_id long, n_lines long, n_dropped long, kept_sha256 string", **options)
