"""Operators against brute force, with nulls, empty and long texts, ties, repeated rows, empty tables and clashing columns."""

import base64
import hashlib
import html
import random
import re
import zlib
from collections import Counter

import numpy as np
import pytest
import tiktoken
from pyspark.sql import functions as F

from seqsig.llm import byte_bpe, compaction, context_mixing, decontaminate, exact_dedup, language_id, line_templates, near_join, repeated_windows, site_tree
from seqsig.llm import common as C

DOCS = "doc_id long, text string, lang string, source string, n_chars long"


def docs_of(spark, texts, langs=None):
    rows = [(i, t, (langs or [None] * len(texts))[i], "s", 0) for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, DOCS)


def cluttered(df):
    """Extra columns with names that the operators use inside."""
    for c in ("block", "bucket", "body", "fp", "sha", "keep_id", "rep", "score", "lang_pred", "held_out", "component_id", "shard", "version", "row", "k1", "k2", "kept", "n_tokens", "ids", "comp", "a", "b", "_gone"):
        df = df.withColumn(c, F.lit("x"))
    return df


def empty(spark):
    return spark.createDataFrame([], DOCS)


rng = random.Random(5)
WORDS = ["".join(rng.choices("abcdefghij", k=rng.randint(1, 7))) for _ in range(300)]
PROSE = lambda n: " ".join(rng.choices(WORDS, k=n))
BASE = PROSE(120)
PASSAGE = PROSE(70)
NEAR = BASE.split()
NEAR[50] = "changed"
TEXTS = [BASE, BASE, " ".join(NEAR), None, "", "  ", "one", "one two three", BASE.replace(" ", " \t\n", 3), PASSAGE + " " + PROSE(30), PROSE(40) + " " + PASSAGE, "x" * 1000, "é" * 400, PROSE(3000), BASE.upper(), "A\nB\n" * 20, "12 34", "one two three"]


# --- exact dedup


def brute_exact(rows):
    norm = {i: re.sub(r"[\x20\x09-\x0D]+", " ", t or "") for i, t in rows}
    groups = {}
    for i, t in norm.items():
        groups.setdefault(t, []).append(i)
    return {i: (min(groups[t]), len(groups[t]), min(groups[t]) == i, hashlib.sha256(t.encode()).hexdigest()) for i, t in norm.items()}


def test_exact(spark):
    df = cluttered(docs_of(spark, TEXTS))
    got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in exact_dedup.exact_groups(df).collect()}
    assert got == brute_exact(enumerate(TEXTS))
    assert {r["doc_id"] for r in exact_dedup.keep_one(df).collect()} == {i for i, x in got.items() if x[2]}
    assert exact_dedup.keep_one(df).columns == df.columns
    assert exact_dedup.exact_groups(empty(spark)).count() == 0


def test_exact_null_ids(spark):
    df = spark.createDataFrame([(None, "a"), (3, "a"), (3, "a"), (None, None)], "doc_id long, text string")
    got = sorted((str(r["doc_id"]), str(r["keep_id"]), r["group_size"], r["kept"]) for r in exact_dedup.exact_groups(df).collect())
    assert got == [("3", "3", 3, True), ("3", "3", 3, True), ("None", "3", 3, False), ("None", "None", 1, True)]


def test_exact_keeps_by_row(spark):
    """Ids that repeat, null ids and copies that agree in id and text."""
    rows = [(1, "a"), (5, "a"), (5, "other text"), (None, "x"), (None, " x"), (None, "x"), (8, "z"), (8, "z"), (9, "z"), (7, None), (6, "")]
    df = cluttered(spark.createDataFrame(rows, "doc_id long, text string"))
    got = sorted(((r["doc_id"] or 0), r["text"]) for r in exact_dedup.keep_one(df).collect() if r["text"] not in ("x",))
    assert got == [(0, " x"), (1, "a"), (5, "other text"), (6, ""), (8, "z")]
    got = [r["text"] for r in exact_dedup.keep_one(spark.createDataFrame([(None, "x"), (None, "x")], "doc_id long, text string")).collect()]
    assert got == ["x"]


def test_exact_over_more_tasks_than_the_session_has(spark):
    texts = [PROSE(20) for _ in range(300)] + ["twin", "twin"]
    spark.conf.set("spark.sql.shuffle.partitions", "1")
    try:
        df = docs_of(spark, texts)
        plan = C.dealt(df, 50)._jdf.queryExecution().toString()
        got = {r["doc_id"]: (r["keep_id"], r["group_size"], r["kept"], r["text_sha256"]) for r in exact_dedup.exact_groups(df, block_bytes=400).collect()}
    finally:
        spark.conf.set("spark.sql.shuffle.partitions", "4")
    assert got == brute_exact(enumerate(texts)) and "REPARTITION_BY_NUM" in plan


@pytest.mark.parametrize("n", [0, 1, 2, 1000])
def test_golomb(n):
    v = np.unique(np.random.default_rng(n).integers(0, 1 << 63, n, dtype=np.uint64) * np.uint64(2))
    assert (exact_dedup.golomb_decode(exact_dedup.golomb_encode(v)) == v).all()


# --- byte BPE


@pytest.fixture(scope="module")
def vocab():
    lines, pattern = byte_bpe.public_vocabulary()
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, lines.splitlines())}
    return lines, pattern, tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})


def test_bpe(spark, vocab):
    lines, pattern, ref = vocab
    df = cluttered(docs_of(spark, TEXTS))
    for r in byte_bpe.encode_column(df, lines, pattern, keep=["doc_id"]).collect():
        text = TEXTS[r["doc_id"]] or ""
        ids = ref.encode_ordinary(text)
        assert list(r["ids"]) == ids and r["n_tokens"] == len(ids)
        assert r["ids_sha256"] == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r["decoded_sha256"] == hashlib.sha256(text.encode()).hexdigest()
    assert byte_bpe.encode_column(empty(spark), lines, pattern).count() == 0


def test_bpe_pieces(vocab):
    lines, pattern, ref = vocab
    enc = byte_bpe.Encoder(lines, pattern, memo=50)
    r = random.Random(2)
    parts = ["a", "b", " ", "  ", "\n", "\t", "é", "漢", "'s", "'re", "1", "½", "!!", "\x1c", "\xa0", "xxx", "the", "ing", "\r\n", "😀"]
    texts = ["".join(r.choices(parts, k=r.randint(0, 50))) for _ in range(600)] + ["a" * 3000, "ab" * 2000, " " * 2000, "aaa" * 21]
    for t, ids in zip(texts, enc.encode_all(texts)):
        assert np.frombuffer(ids, "<u4").tolist() == ref.encode_ordinary(t)
        assert enc.decode(ids) == t.encode()
    for t in ("hello", "abababab", "zzzzzzz" * 9):
        assert enc.vocabulary.merge(t.encode()) == np.frombuffer(enc.vocabulary.merge_all([t.encode()])[0], "<u4").tolist() or t.encode() in enc.vocabulary.ranks


# --- repeated windows


def brute_windows(texts, width):
    raw = [(t or "").encode() for t in texts]
    seen = {}
    for d, t in enumerate(raw):
        for i in range(len(t) - width + 1):
            seen.setdefault(t[i : i + width], []).append((d, i))
    gone = [np.zeros(len(t), bool) for t in raw]
    for where in seen.values():
        if len(where) > 1:
            for d, i in where:
                gone[d][i : i + width] = True
    out = {}
    for d, (t, m) in enumerate(zip(raw, gone)):
        spans = int((m & ~np.r_[False, m[:-1]]).sum()) if len(m) else 0
        out[d] = (len(t), int(m.sum()), spans, hashlib.sha256(bytes(np.frombuffer(t, np.uint8)[~m])).hexdigest())
    return out


@pytest.mark.parametrize("width", [200, 40])
def test_windows(spark, width):
    df = cluttered(docs_of(spark, TEXTS))
    got = {r["doc_id"]: (r["n_bytes"], r["n_removed"], r["n_spans"], r["kept_sha256"]) for r in repeated_windows.repeat_digests(df, width).collect()}
    assert got == brute_windows(TEXTS, width)
    assert repeated_windows.repeat_digests(empty(spark)).count() == 0


def test_windows_long_pieces(spark, monkeypatch):
    monkeypatch.setattr(repeated_windows, "PIECE", 500)
    monkeypatch.setattr(repeated_windows, "CHUNK", 700)
    texts = [t or "" for t in TEXTS]
    h, p, n = repeated_windows.block_anchors([t.encode() for t in texts], 40)
    assert n.sum() == sum(max(0, len(t.encode()) - 39) for t in texts)
    kept = {r["doc_id"]: bytes(r["kept"]) for r in repeated_windows.remove_repeats(docs_of(spark, TEXTS), 40).collect()}
    assert {d: hashlib.sha256(k).hexdigest() for d, k in kept.items()} == {d: x[3] for d, x in brute_windows(TEXTS, 40).items()}


@pytest.mark.parametrize("hot", [0, 1])
def test_windows_of_hot_anchors(spark, hot):
    """One 110-byte string in different surroundings: with hot anchors the result is the same, and no owner gets them all."""
    r = random.Random(3)
    noise = lambda n: "".join(r.choices("abcdefghijklmnop ", k=n))
    common, passage = noise(110), noise(260)
    texts = [noise(300) + common + noise(300) for _ in range(60)] + [noise(50) + passage + noise(90) for _ in range(6)] + TEXTS
    df = docs_of(spark, texts)
    got = {x["doc_id"]: (x["n_bytes"], x["n_removed"], x["n_spans"], x["kept_sha256"]) for x in repeated_windows.repeat_digests(df, 200, block_bytes=2000, hot=hot).collect()}
    assert got == brute_windows(texts, 200)


def test_hot_windows_spread():
    texts = [bytes(rng.choices(b"abcdefgh", k=300)) for _ in range(64)]
    whole = b"".join(texts)
    p = np.arange(64) * 300
    made = repeated_windows.hot_windows(whole, p, np.full(64, 101), 200, 16)
    sizes = [len(C.unpack(x)[0]) for x in made.values()]
    assert len(made) == 16 and sum(sizes) == 64 * 101 and max(sizes) < 2 * 64 * 101 / 16


@pytest.mark.parametrize("width", [4, 8, 13, 20])
def test_colliding_hashes_are_settled_by_bytes(width):
    a = np.frombuffer(bytes(rng.choices(b"ab", k=400)), np.uint8)
    at = np.arange(len(a) - width + 1)
    label = np.zeros(len(at), np.uint64)
    label[::2] = 1
    groups = {}
    for i in at.tolist():
        groups.setdefault((int(label[i]), a[i : i + width].tobytes()), []).append(i)
    want = np.zeros(len(at), bool)
    want[[i for g in groups.values() if len(g) > 1 for i in g]] = True
    assert (repeated_windows.truly_tied(a, at, label, width) == want).all()


# --- n-gram Jaccard join


def brute_near(texts, width, percent):
    sets = []
    for t in texts:
        w = re.sub(r"[A-Z]", lambda m: m[0].lower(), t or "").encode().split()
        sets.append({tuple(w[i : i + width]) for i in range(len(w) - width + 1)} if len(w) >= width else ({tuple(w)} if w else set()))
    comp = list(range(len(texts)))

    def root(i):
        while comp[i] != i:
            i = comp[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            if sets[i] and 100 * len(sets[i] & sets[j]) >= percent * len(sets[i] | sets[j]) and sets[j]:
                a, b = root(i), root(j)
                comp[max(a, b)] = min(a, b)
    return {i: (len(sets[i]), root(i)) for i in range(len(texts))}


def variants(n, edits, words=90):
    out, base = [], PROSE(words).split()
    for _ in range(n):
        w = list(base)
        for _ in range(rng.randint(0, edits)):
            w[rng.randrange(len(w))] = rng.choice(WORDS) + "q"
        out.append(" ".join(w))
    return out


@pytest.mark.parametrize("few", [0, 1000])
def test_components(spark, few):
    from seqsig.llm.graph import components

    r = random.Random(2)
    edges = [(a, b) for a, b in ((r.randrange(400), r.randrange(400)) for _ in range(260)) if a != b] + [(i, i + 1) for i in range(500, 560)]
    comp = {x: x for e in edges for x in e}
    for _ in comp:
        for a, b in edges:
            comp[a] = comp[b] = min(comp[a], comp[b])
    got = components(spark.createDataFrame(edges, "a long, b long").repartition(5), few=few).collect()
    assert {x["node"]: x["component"] for x in got} == comp and len(got) == len(comp)


def test_near(spark):
    texts = TEXTS + variants(40, 4) + variants(12, 9) + variants(25, 2, 2400)
    df = cluttered(docs_of(spark, texts))
    got = {r["doc_id"]: (r["n_shingles"], r["component_id"]) for r in near_join.near_components(df, 4, 85).collect()}
    assert got == brute_near(texts, 4, 85)


def test_near_keep(spark):
    df = docs_of(spark, TEXTS)
    want = {i for i, (_, c) in brute_near(TEXTS, 5, 80).items() if c == i}
    assert {r["doc_id"] for r in near_join.keep_one(df).collect()} == want
    assert near_join.near_components(empty(spark)).count() == 0


def test_near_by_row(spark):
    """Ids that repeat link what they hold; rows without an id link like others; an empty row goes with its id."""
    a, b, c = PROSE(60), PROSE(60), PROSE(60)
    other = " ".join([*a.split()[:-1], "changed"])
    rows = [(3, a), (7, a), (7, b), (9, b), (9, ""), (None, other), (None, c), (None, c + " more"), (20, ""), (21, None), (20, "")]
    df = cluttered(spark.createDataFrame(rows, "doc_id long, text string"))
    got = sorted((r["doc_id"] or 0, r["n_shingles"], r["component_id"] or 0) for r in near_join.near_components(df).collect())
    assert got == [(0, 57, 0), (0, 57, 3), (0, 58, 0), (3, 57, 3), (7, 57, 3), (7, 57, 3), (9, 0, 3), (9, 57, 3), (20, 0, 20), (20, 0, 20), (21, 0, 21)]
    kept = sorted((r["doc_id"] or 0, (r["text"] or "").split()[:1]) for r in near_join.keep_one(df).collect())
    assert kept == sorted([(3, a.split()[:1]), (0, c.split()[:1]), (9, []), (20, []), (20, []), (21, [])])


def test_near_hot_element(spark):
    """Many members at one element, of many sizes, with links between them and none: several blocks and owners."""
    r = random.Random(11)
    core = PROSE(30).split()
    texts = [" ".join([*core, *(r.choice(WORDS) + "z" for _ in range(r.randint(0, 12)))]) for _ in range(150)]
    for percent in (85, 60):
        got = {x["doc_id"]: (x["n_shingles"], x["component_id"]) for x in near_join.near_components(docs_of(spark, texts), 4, percent, block_bytes=4000).collect()}
        assert got == brute_near(texts, 4, percent)


# --- decontamination


def brute_distance(item, text):
    row = [0] * (len(text) + 1)
    for i, a in enumerate(item, 1):
        old, row = row, [i]
        for j, b in enumerate(text, 1):
            row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (a != b)))
    return min(row)


def edit_distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        old, row = row, [i]
        for j, y in enumerate(b, 1):
            row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (x != y)))
    return row[-1]


def test_leaks(spark):
    items = [(0, PASSAGE), (1, PROSE(40)), (2, None), (3, ""), (4, "short"), (5, PROSE(30)), (5, "second text of item five")]
    edited = list(items[1][1])
    for at in (10, 60, 100):
        edited[at] = "#"
    texts = [*TEXTS, "before " + "".join(edited) + " after", items[5][1].upper().replace(" ", "\n"), "a short one"]
    df, bench = cluttered(docs_of(spark, texts)), spark.createDataFrame(items, "item_id long, text string")
    got = {(r["doc_id"], r["item_id"]): r["distance"] for r in decontaminate.find_leaks(df, bench).collect()}
    want = {}
    for d, t in enumerate(texts):
        for i, x in items:
            a, b = decontaminate.normalise(x), decontaminate.normalise(t)
            if a and b:
                dist = brute_distance(a, b)
                if dist <= int(0.07 * len(a)):
                    want[d, i] = min(dist, want.get((d, i), 99))
    assert got == want
    for r in decontaminate.find_leaks(df, bench).collect():  # the place holds the item at that distance, from end to end
        found = decontaminate.normalise(texts[r["doc_id"]])[r["start"] : r["stop"]]
        assert r["distance"] in [edit_distance(decontaminate.normalise(x), found) for i, x in items if i == r["item_id"]]
    kept = {r["doc_id"] for r in decontaminate.drop_leaks(df, bench).collect()}
    assert kept == set(range(len(texts))) - {d for d, _ in got}
    assert decontaminate.find_leaks(df, bench.limit(0)).count() == 0 and decontaminate.find_leaks(empty(spark), bench).count() == 0


# --- language ID


def test_language(spark):
    langs = {"en": "the of and to in is that it for was on are with", "de": "der die und das nicht von mit sich auf für ist im dem", "fr": "le la les des est dans que pour une sur avec pas"}
    r = random.Random(1)
    texts, tags = [], []
    for i in range(240):
        k = sorted(langs)[i % 3]
        texts.append(" ".join(r.choices(langs[k].split(), k=r.randint(5, 60))))
        tags.append(k)
    texts += [None, "", "123 456", "ж"]
    tags += [None, "en", "en", None]
    df = cluttered(docs_of(spark, texts, tags))
    model = language_id.train(df, 60)
    got = {x["doc_id"]: (x["lang_pred"], x["score"]) for x in language_id.identify(df, model, keep=["doc_id"]).collect()}
    assert all(0 <= s <= 1 for _, s in got.values())
    held = [i for i in range(240) if zlib.crc32(str(i).encode()) % 4 == 2]
    assert np.mean([got[i][0] == tags[i] for i in held]) > 0.97
    assert [got[i][0] for i in (240, 241, 242)] == ["und"] * 3 and got[243][0] in langs
    assert language_id.train(df.where("lang IS NULL")) is None
    assert {x["lang_pred"] for x in language_id.identify(df, None).collect()} == {"und"}


def test_language_by_plain_kernels():
    """Kernels over Python sets, all landmarks and texts at once."""
    r = random.Random(6)
    langs = {"a": "abcde", "b": "cdefg", "c": "efghi"}
    tags = [sorted(langs)[i % 3] for i in range(45)]
    texts = [" ".join("".join(r.choices(langs[t], k=r.randint(1, 5))) for _ in range(r.randint(3, 12))) for t in tags]
    model = language_id.fit(texts[:30], tags[:30], n_landmarks=12, n_features=100_000)
    grams = lambda t: {x[i : i + n] for x in [f" {t.lower()} ".encode()] for n in range(1, 5) for i in range(len(x) - n + 1)}
    marks = [t for c in sorted(langs) for t in [x for x, y in zip(texts[:30], tags) if y == c][:4]]
    known = set().union(*map(grams, marks))
    sets, land = [grams(t) & known for t in texts], [grams(t) for t in marks]
    kernel = lambda a, b: np.array([[len(x & z) / np.sqrt(len(x) * len(z)) for z in b] for x in a])
    val, vec = np.linalg.eigh(kernel(land, land))
    root = vec[:, val > val.max() * 1e-6] / np.sqrt(val[val > val.max() * 1e-6])
    phi = kernel(sets, land) @ root
    y = np.where(np.array(tags[:30])[:, None] == np.array(sorted(langs))[None, :], 1.0, -1.0)
    w = np.linalg.solve(phi[:30].T @ phi[:30] + 1e-2 * 30 / 3 * np.eye(phi.shape[1]), phi[:30].T @ (y - y.mean(0)))
    f = phi @ w + y.mean(0)
    e = np.exp(6.0 * (f - f.max(1, keepdims=True)))
    best, score = model.predict(texts)
    assert (best == f.argmax(1)).all() and np.allclose(score, (e / e.sum(1, keepdims=True)).max(1), atol=1e-3)


# --- context mixing


def brute_base(texts, held):
    seen, toks = {}, []
    for t, h in zip(texts, held):
        w = re.sub(r"[A-Z]", lambda m: m[0].lower(), t or "").encode().split() + [b"\n"]
        toks.append(w)
        if not h:
            for x in w:
                seen[x] = seen.get(x, 0) + 1
    n, v = sum(seen.values()), len(seen)
    return [(len(w), sum(x in seen for x in w), n, sum(np.log10((seen.get(x, 0) + 0.5) / (n + 0.5 * (v + 1))) for x in w)) for w in toks]


def test_lm(spark):
    r = random.Random(4)
    vocabulary = ["".join(r.choices(["th", "er", "on", "in", "at"], k=r.randint(1, 3))) for _ in range(60)]
    phrases = [" ".join(r.choices(vocabulary, k=12)) for _ in range(25)]
    texts = TEXTS + [" ".join([*r.choices(vocabulary, k=20), *r.choices(phrases, k=4)]) for _ in range(150)]
    held = [zlib.crc32(str(i).encode()) % 5 == 1 for i in range(len(texts))]
    df = cluttered(docs_of(spark, texts))
    got = {x["doc_id"]: x for x in context_mixing.lm_scores(df, F.crc32(F.col("doc_id").cast("string")) % 5 == 1).collect()}
    for i, (n, known, total, base) in enumerate(brute_base(texts, held)):
        x = got[i]
        assert (x["held_out"], x["n_tokens"], x["n_known"], x["train_tokens"]) == (held[i], n, known, total)
        assert x["base_score"] == pytest.approx(base)
    own = [i for i in range(len(TEXTS), len(texts)) if held[i]]
    assert sum(got[i]["score"] for i in own) > sum(got[i]["base_score"] for i in own)
    assert all(x["score"] < 0 for x in got.values())
    assert context_mixing.lm_scores(empty(spark), F.lit(False)).count() == 0
    nothing = context_mixing.lm_scores(docs_of(spark, ["ab", None]), F.lit(True)).collect()
    assert sorted(round(x["score"], 3) for x in nothing) == sorted(round(-8 * n * np.log10(2), 3) for n in (4, 1))


def brute_scores(texts, held):
    """Every byte and token by dictionaries, each observation of a learned text without itself; weights of one mixer over all strings."""
    words = [re.sub(r"[A-Z]", lambda m: m[0].lower(), t or "").encode().split() for t in texts]
    raw = [context_mixing.HEAD + (b" ".join(w) + b" \n" if w else b"\n") for w in words]
    strings = [[r[i : i + 5] for i in range(len(r) - 4)] for r in raw]
    seen = Counter(x for s, h in zip(strings, held) if not h for x in s)
    every = sorted({x for s in strings for x in s})
    model = context_mixing.Mixer(np.array([int.from_bytes(x, "big") for x in every], np.uint64), np.array([seen[x] for x in every]), room=512)
    model.learn()
    model.refine(model.refinement())
    nodes = Counter()
    for x, n in seen.items():
        for k in range(5):
            for bit in range(8):
                nodes[x[4 - k : 4], bit, x[4] >> bit + 1, x[4] >> bit & 1] += n

    def byte(x, less):
        cost = 0.0
        for bit in range(8):
            one, s, gate, cells = x[4] >> bit & 1, [], 0, []
            for k in range(5):
                n = [nodes[x[4 - k : 4], bit, x[4] >> bit + 1, v] - (less and v == one) for v in (0, 1)]
                s.append(np.log((n[1] + 0.3) / (n[0] + 0.3)))
                gate = k + 1 if sum(n) > 0 else gate
                cells.append(2 * sum(sum(n) >= v for v in context_mixing.LEVELS) + (n[1] <= 0 or n[0] <= 0))
            z = np.clip(sum(model.w[gate, k, c] * v for k, (c, v) in enumerate(zip(cells, s))), -9, 9)
            z += model.apm[gate, int(model._cell(z))]
            cost -= np.log1p(np.exp(-z if one else z))
        return cost

    tokens = [[b"<", b"<", *w, b"\n"] for w in words]
    one, three = Counter(x for t, h in zip(tokens, held) if not h for x in t[2:]), Counter((*t[i - 2 : i], t[i]) for t, h in zip(tokens, held) if not h for i in range(2, len(t)))
    after = {}
    for k, n in three.items():
        after.setdefault(k[:2], {})[k[2]] = n
    out = []
    for t, s, h in zip(tokens, strings, held):
        score, at = 0.0, 0
        for i in range(2, len(t)):
            size = len(t[i]) + (t[i] != b"\n")
            p = np.exp(sum(byte(x, not h) for x in s[at : at + size]))
            at += size
            for table in (one, after.get((t[i - 2], t[i - 1]), {})):
                mine = {k: n - (not h and k == t[i]) for k, n in table.items()}
                mine = {k: n for k, n in mine.items() if n}
                if mine:
                    p = (mine.get(t[i], 0) + len(mine) * p) / (sum(mine.values()) + len(mine))
            score += np.log10(p)
        out.append(score)
    return out


def test_lm_scores_by_hand(spark):
    r = random.Random(9)
    texts = [" ".join(r.choices(WORDS[:25], k=r.randint(0, 14))) for _ in range(40)] + ["Twice the same text here", "twice the same text here", None, "!", "x" * 40]
    held = [zlib.crc32(str(i).encode()) % 5 == 1 for i in range(len(texts))]
    got = {x["doc_id"]: x["score"] for x in context_mixing.lm_scores(cluttered(docs_of(spark, texts)), F.crc32(F.col("doc_id").cast("string")) % 5 == 1, owners=1, block_bytes=300, room=512).collect()}
    for i, want in enumerate(brute_scores(texts, held)):
        assert got[i] == pytest.approx(want, rel=0.02)  # with so much room, cells of the hashed tables hardly collide


def test_lm_scores_do_not_depend_on_blocks(spark):
    r = random.Random(8)
    texts = [" ".join("".join(r.choices("ab", k=r.randint(2, 6))) for _ in range(20)) for _ in range(60)] + [" ".join(f"{x}ab" for x in "cdefghijklmnopqrstuvwxyz")]
    df = docs_of(spark, texts)
    few, many = ({x["doc_id"]: x["score"] for x in context_mixing.lm_scores(df, F.col("doc_id") == 60, block_bytes=n, owner_bytes=500).collect()} for n in (4 << 20, 150))
    assert few == pytest.approx(many, rel=1e-6)
    one = context_mixing.lm_scores(df, F.col("doc_id") == 60, owners=1).where("held_out").first()
    assert few[60] == pytest.approx(one["score"], rel=0.05) and one["bits_per_byte"] < 7


def test_low_counts():
    texts = [PROSE(200).encode() for _ in range(3)]
    keys = [np.array([int.from_bytes(t[i : i + 5], "big") for i in range(len(t) - 4)], np.uint64) for t in texts]
    sent = [context_mixing.low_asked(*np.unique(k, return_counts=True)) for k in keys]
    answered = {b: context_mixing.low_answered(b, [x[b] for x in sent if b in x], 4) for b in {b for x in sent for b in x}}
    every = np.concatenate(keys)
    for o in range(4):
        low = context_mixing.low_counts([(b, x[o]) for b, x in sorted(answered.items())])
        own = every[context_mixing._owner_of(every >> np.uint64(8) & np.uint64(0xFFFFFF), 4) == o]
        for k, (key, count) in enumerate(low):
            mask = np.uint64((1 << 8 * (k + 1)) - 1)
            want = dict(zip(*(x.tolist() for x in np.unique(every & mask, return_counts=True))))
            got = {x: n for x, n in zip(key.tolist(), count.tolist()) if n}
            assert all(want[x] == n for x, n in got.items()) and set((own & mask).tolist()) <= set(got)
            assert k == 2 or got == want


def test_mixer_is_a_distribution():
    context = b"then"
    keys = np.array([int.from_bytes(context + bytes([i]), "big") for i in range(256)], np.uint64)
    count = np.zeros(256)
    count[[97, 98, 32]] = 5, 2, 9
    m = context_mixing.Mixer(keys, count)
    m.learn()
    p = 10.0 ** m.costs()[0].astype(np.float64)
    assert p.sum() == pytest.approx(1, abs=1e-4) and p[32] == p.max()


# --- line templates


def test_templates(spark):
    line = lambda i: f"page {i} of the report was printed"
    texts = [f"{PROSE(8)}\n{line(i)}\n{PROSE(9)}" for i in range(8)] + [None, "", "ok", "one line only here", "\n\n", f"{line(3)}\r"]
    got = {r["doc_id"]: r for r in line_templates.without_templates(cluttered(docs_of(spark, texts))).collect()}
    for i in range(8):
        assert got[i]["text"] == "\n".join(texts[i].split("\n")[::2]) and got[i]["n_dropped"] == 1
    assert [got[i]["text"] for i in range(8, 14)] == ["", "", "ok", "one line only here", "\n\n", ""]
    few = line_templates.template_digests(docs_of(spark, texts[:4])).agg(F.sum("n_dropped")).first()[0]
    assert few == 0 and line_templates.template_digests(empty(spark)).count() == 0


def test_templates_of_short_lines(spark):
    texts = [f"{PROSE(8)}\nLes.\nAnd ornd.\n\npage {i}\n {WORDS[i]} end\n{i}7\n2024" for i in range(6)] + ["Les.", "And other."]
    got = {r["doc_id"]: r["text"] for r in line_templates.without_templates(docs_of(spark, texts)).collect()}
    for i in range(6):
        assert got[i].split("\n") == [texts[i].split("\n")[k] for k in (0, 3, 5, 6)]
    assert got[6] == "" and got[7] == "And other."


def brute_templates(texts, least_docs, depth, alike):
    """What is left of each text: leaves by token count and first tokens, seeds by documents and text, support by sets of documents."""
    field = lambda t: b"<*>" if re.search(rb"\d", t) else t

    def general(line):
        own = line.split()
        got = [field(t) for t in own]
        return tuple(own if len(own) < depth and set(got) == {b"<*>"} else got)

    leaves = {}
    for d, t in enumerate(texts):
        for line in (t or "").encode().split(b"\n"):
            if g := general(line):
                leaves.setdefault((len(g), g[:depth]), {}).setdefault(g, set()).add(d)
    drop = set()
    for lines in leaves.values():
        left = sorted(lines, key=lambda g: (-len(lines[g]), b" ".join(g)))
        while left:
            took = [g for g in left if np.mean([x == y for x, y in zip(g, left[0])]) >= alike]
            if len(set().union(*(lines[g] for g in took))) >= least_docs:
                drop.update(took)
            left = [g for g in left if g not in took]
    return ["\n".join(x.decode() for x in (t or "").encode().split(b"\n") if general(x) not in drop) for t in texts]


def test_templates_by_hand(spark):
    r = random.Random(21)
    words = ["alpha", "beta", "gamma", "delta", "7", "x12", "é"]
    texts = ["\n".join(" ".join(r.choices(words, k=r.choice([0, 1, 2, 4, 4, 6]))) for _ in range(r.randint(1, 7))) for _ in range(120)]
    texts += ["a b c d e f g h i j\n" * 3, None, texts[0], texts[0]] + [f"head of page {i}\nbody {i} here\nhead of page {i} again" for i in range(4)]
    for least, alike in ((5, 0.7), (3, 0.5)):
        got = {x["doc_id"]: x["text"] for x in line_templates.without_templates(cluttered(docs_of(spark, texts)), least_docs=least, alike=alike, block_bytes=900).collect()}
        assert [got[i] for i in range(len(texts))] == brute_templates(texts, least, 3, alike)


def test_cluster_support():
    groups = line_templates.cluster([b"a b c d", b"a b c e", b"x y z w"], [3, 2, 1], [[0, 1]], 0.7)
    assert [(sorted(m), t, s) for m, t, s in groups] == [([0, 1], b"a b c <*>", 4), ([2], b"x y z w", 1)]


# --- site tree


def test_site(spark, sf):
    page = "<html><head><title>T</title><script>var t='</p>';</script></head><body><nav><a>menu</a></nav><article><h1>H &amp; 1</h1><p>one <b>two</b>\n three<p>four<div class='ad'>buy</div></article><div class='comments'>bad</div><footer>f</footer></body></html>"
    rows = [(1, "http://a.b/x", page), (2, None, None), (3, "http://a.b/y", "plain &lt;text&gt;"), (4, "", "<p>" * 50), (5, "http://a.b/x", page)]
    df = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("block", F.lit(1)).withColumn("text", F.lit("t"))
    got = {r["page_id"]: r["text"] for r in site_tree.extract(df).collect()}
    assert got == {1: "H & 1 one two three four", 2: "", 3: "plain <text>", 4: "", 5: "H & 1 one two three four"}
    pages = spark.read.parquet(f"{sf}/pages.parquet")
    src = {r["page_id"]: r["html"] for r in pages.collect()}
    for r in site_tree.extract(pages).collect():
        inner = re.search(r"<article[^>]*>(.*?)(?:</article>|<footer|$)", src[r["page_id"]], re.S)
        assert r["text"] == (" ".join(html.unescape(re.sub(r"<[^>]+>", " ", inner[1])).split()) if inner else "")
        assert r["n_chars"] == len(r["text"])


def test_site_tree_drops_what_a_host_repeats(spark):
    rows = [(i, f"http://h.x/{i}", f"<body><div><p>same words on every page</p></div><div><p>{PROSE(12)}</p></div></body>") for i in range(12)]
    got = [r["text"] for r in site_tree.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()]
    assert not any("same words" in t for t in got) and all(t for t in got)


def test_site_tree_judges_articles_and_what_lies_beside_them(spark):
    notice = "<div><p>subscribe to read more of this</p></div>"
    rows = [(i, f"http://h.x/{i}", f"<body><article>{notice}<p>{PROSE(12)}</p></article></body>") for i in range(12)]
    rows += [(20 + i, f"http://t.x/{i}", f"<body><article><p>see also</p></article><div><p>{PROSE(40)}</p></div></body>") for i in range(12)]
    rows += [(40 + i, f"http://c.x/{i}", "<body><article><p>one article, many addresses</p></article></body>") for i in range(12)]
    got = {r["page_id"]: r["text"] for r in site_tree.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    plain = lambda t: " ".join(re.sub(r"<[^>]+>", " ", t).split())
    for i in range(12):
        assert got[i] == plain(rows[i][2].replace(notice, ""))
        assert got[20 + i] == plain(rows[12 + i][2].replace("see also", ""))
        assert got[40 + i] == "one article, many addresses"


def test_site_pages_without_end(spark):
    """Very deep and very long pages, quotes and tags that never close."""
    pages = ["<div>" * 100_000 + "deep" + "</div>" * 100_000, "<i>" * 50_000 + "inline", "<p>hello</p><p class='a>" + "<b>z</b>" * 1_200_000, "a <p title=\"x" * 1000, "<b><div>" + "<i>" * 30_000 + "</b>" * 30_000 + "end", "x <" + "<" * 1_000_000]
    df = spark.createDataFrame([(i, f"http://h.x/{i}", t) for i, t in enumerate(pages)], "page_id long, url string, html string")
    got = {r["page_id"]: r["text"] for r in site_tree.extract(df).collect()}
    assert got[0] == "deep" and got[1] == "inline" and got[2].startswith("hello z") and got[4] == "end" and got[5] == pages[5]
    assert got[3].startswith("a")


def test_site_attributes():
    node = lambda a: site_tree.Node("div", a)
    assert not node(' title="a hidden menu" data-id="nav"').never and node(" hidden").never and node(' class="nav"').never
    assert node(" class='x' class='nav'").mark == "div|x||"


def test_site_importance_is_entropy(spark):
    """Importances by hand: normalised entropy of what a host's pages say in each place, pages of one text counted once."""
    say = lambda i: ["same", f"own {i}", f"two {i % 2}"]
    rows = [(i, f"http://h.x/{i}", "<body>" + "".join(f"<div><p>{x}</p></div>" for x in say(i)) + "</body>") for i in range(8)]
    rows += [(100 + i, f"http://h.x/{i}?again", rows[0][2]) for i in range(20)]
    entropy = {0: 0.0, 1: 1.0, 2: np.log(2) / np.log(8)}  # the copies of page 0 count once
    df = spark.createDataFrame(rows, "page_id long, url string, html string")
    for threshold in (0.05, 0.4):
        got = {r["page_id"]: r["text"] for r in site_tree.extract(df, threshold=threshold, g=1.0).collect()}
        for i in range(8):
            assert got[i] == " ".join(x for k, x in enumerate(say(i)) if entropy[k] >= threshold)


# --- compaction


def test_compaction(spark, tmp_path):
    df = docs_of(spark, [PROSE(30) for _ in range(64)] + [None, ""]).select("doc_id", "text")
    table = compaction.ShardedTable(spark, f"{tmp_path}/t")
    size = F.coalesce(F.octet_length("text"), F.lit(0))
    assert table.append(df.where("doc_id % 2 = 0"), F.floor(F.col("doc_id") / 4), size) == 1
    assert table.manifest().count() == 17
    version = table.compact(base=64, fan=4, target=4000)
    assert version == 2 and table.manifest().count() < 17
    assert sorted(r["doc_id"] for r in table.rows().collect()) == sorted(r["doc_id"] for r in df.where("doc_id % 2 = 0").collect())
    assert sorted(r["doc_id"] for r in table.rows(1).collect()) == sorted(r["doc_id"] for r in table.rows(2).collect())
    with pytest.raises(RuntimeError):
        table.commit(table.manifest(), 2)
    table.vacuum()
    assert table.versions() == [2] and table.rows().count() == 33
    assert compaction.compacted(empty(spark)).count() == 0
    nulls = compaction.compacted(spark.createDataFrame([(None, "a"), (1, None)], "doc_id long, text string")).collect()
    assert {(r["doc_id"], r["shard"], r["text_sha256"] is None) for r in nulls} == {(None, -1, False), (1, 0, True)}


def test_compaction_of_several_appends(spark, tmp_path):
    """Arrivals of several appends, some with the same number, merge across folders; columns of any name are carried along."""
    df = cluttered(docs_of(spark, [PROSE(30) for _ in range(48)] + [None, None]))
    table = compaction.ShardedTable(spark, f"{tmp_path}/t")
    size = F.coalesce(F.octet_length("text"), F.lit(0))
    for part in range(3):
        table.append(df.where(F.col("doc_id") % 3 == part), F.floor(F.col("doc_id") / 4), size)
    table.append(df.where("doc_id < 2"), F.lit(0), size)  # repeated rows
    assert table.versions() == [1, 2, 3, 4]
    version = table.compact(base=64, fan=4, target=4000)
    want = sorted([*range(50), 0, 1])
    assert sorted(r["doc_id"] for r in table.rows().collect()) == want and version == 5
    rows = {tuple(r[c] for c in df.columns) for r in table.rows().collect()}
    assert rows == {tuple(r) for r in df.collect()}
    now = table.manifest().collect()
    assert sum(r["n_rows"] for r in now) == 52 and len({r["shard"] for r in now}) == len(now) < 13
    again = compaction.ShardedTable(spark, f"{tmp_path}/t")  # another session's reader, which knows no schema
    assert sorted(r["doc_id"] for r in again.rows().collect()) == want
    again.vacuum()
    assert sorted(r["doc_id"] for r in again.rows().collect()) == want and again.versions() == [5]


def test_compaction_commits(spark, tmp_path, monkeypatch):
    """Two writers of one version: one wins, the other's append follows; a writer that dies leaves nothing in the way."""
    df = docs_of(spark, [PROSE(5) for _ in range(8)]).select("doc_id", "text")
    size, arrival = F.octet_length("text"), F.col("doc_id")
    one, two = (compaction.ShardedTable(spark, f"{tmp_path}/t") for _ in range(2))
    one.append(df.where("doc_id < 4"), arrival, size)
    stale = one._next()
    assert two.append(df.where("doc_id >= 4"), arrival, size) == 2
    with pytest.raises(compaction.Taken):
        one.commit(one.manifest(1), stale)
    turns = iter([2, 3])
    monkeypatch.setattr(one, "_next", lambda: next(turns))
    assert one.append(df.where("doc_id = 0"), arrival, size) == 3  # the second try
    assert sorted(r["doc_id"] for r in one.rows().collect()) == sorted([*range(8), 0])
    two._write(df.withColumn("__shard", F.lit(1)))  # dies before its commit
    assert two.append(df.where("doc_id = 1"), arrival, size) == 4
    open(f"{tmp_path}/t/manifest/v=00000005", "w").close()  # dies within its commit
    assert two.versions()[-1] == 4 and two.rows().count() == 10
    with pytest.raises(compaction.Taken):
        two.compact(base=1, fan=2, target=1000)
    monkeypatch.setattr(compaction, "STALE", -1)
    assert two.compact(base=1, fan=2, target=1000) == 6 and two.rows().count() == 10
    two.vacuum(orphan=-1)
    assert two.rows().count() == 10 and two.versions() == [6]


# --- pipeline


def test_pipeline(spark, sf):
    import corpus_pipeline

    docs = {r["doc_id"]: r["text"] for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    bench = [decontaminate.normalise(r["text"]) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    got = {r["doc_id"]: r for r in corpus_pipeline.run(spark, sf).collect()}
    left = {i for i, t in docs.items() if t and re.search(r"[^\W\d_]", t)}
    exact = brute_exact((i, docs[i]) for i in sorted(left))
    left = [i for i in sorted(left) if exact[i][2]]
    near = brute_near([docs[i] for i in left], 5, 80)
    left = [i for k, i in enumerate(left) if near[k][1] == k]
    clean = [i for i in left if not any(b and b in decontaminate.normalise(docs[i]) for b in bench)]
    assert set(got) <= set(clean) and len(clean) - len(got) <= 1
    for r in got.values():
        assert r["decoded_sha256"] == hashlib.sha256(docs[r["doc_id"]].encode()).hexdigest()
    columns = spark.read.parquet(f"{sf}/documents.parquet").columns
    assert corpus_pipeline.known_language(spark, spark.read.parquet(f"{sf}/documents.parquet"), sf).columns == columns
