"""Language identification with blended-spectrum string kernels.

Two texts are compared by the byte n-grams (n = 1..4, lower case, edges of words
included) that both hold: k(x, z) = |S(x) & S(z)| / sqrt(|S(x)| |S(z)|), S being
the set of n-grams present, within the n-grams of the landmark texts. Nystroem
features over a few landmarks and one-versus-rest kernel ridge regression give a
model of bounded size; scoring is a presence matrix times the landmarks' matrix
times the ridge weights, batch by batch.

Null text, or text without a letter, is `und` with score 1. A text with letters
but no known n-gram gets the most frequent language and score 1 / #languages.
With no labelled row at all every text is `und`, score 0. Texts of any length
are read whole; repeated rows get equal answers; ties of the kernel scores go to
the first label in order; an empty table gives an empty result.
"""

from __future__ import annotations

import pickle
import re
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window, functions as F

from . import common as C

LETTER = re.compile(r"[^\W\d_]")
SLOTS = 1 << 22


def _slot(code: np.ndarray) -> np.ndarray:
    return ((code * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(42)).astype(np.int64)


def _codes(buf: np.ndarray, n: int) -> np.ndarray:
    """n-grams of a byte buffer as integers; the length is part of the code."""
    code = np.full(max(0, len(buf) - n + 1), n, np.uint64)
    for i in range(n):
        code = (code << np.uint64(8)) | buf[i : len(buf) - n + 1 + i]
    return code


@dataclass
class KernelModel:
    labels: list[str]
    slot_of: np.ndarray  # feature of each hash slot, -1 none
    code_of: np.ndarray  # exact n-gram of each feature
    longest: int
    landmarks: np.ndarray  # features x landmarks, scaled by 1/sqrt(|S(z)|)
    weights: np.ndarray  # landmarks x labels: Nystroem map times ridge weights
    bias: np.ndarray
    temperature: float = 6.0

    def presence(self, texts: list[str]) -> np.ndarray:
        out = np.zeros((len(texts), len(self.code_of)), np.float32)
        raw = [b" " + t.lower().encode() + b" " for t in texts]
        buf = np.frombuffer(b"\x00".join(raw), np.uint8).astype(np.uint64)
        owner = np.repeat(np.arange(len(raw), dtype=np.int32), [len(r) + 1 for r in raw])
        for n in range(1, self.longest + 1):
            code = _codes(buf, n)
            f = self.slot_of[_slot(code)]
            hit = np.flatnonzero(f >= 0)
            f = f[hit]
            same = self.code_of[f] == code[hit]
            out[owner[hit[same]], f[same]] = 1
        return out

    def predict(self, texts: list[str], batch_chars: int = 1 << 18, most: int = 256) -> tuple[np.ndarray, np.ndarray]:
        """Label index and score of each text; -1 where no n-gram is known."""
        best, score, at = np.zeros(len(texts), np.int64), np.zeros(len(texts)), 0
        while at < len(texts):
            end, size = at, 0
            while end < len(texts) and end - at < most and (end == at or size + len(texts[end]) <= batch_chars):
                size += len(texts[end])
                end += 1
            x = self.presence(texts[at:end])
            known = x.sum(1)
            k = (x @ self.landmarks) / np.sqrt(np.maximum(known, 1))[:, None]
            f = (k @ self.weights + self.bias).astype(np.float64)
            e = np.exp(self.temperature * (f - f.max(1, keepdims=True)))
            p = e / e.sum(1, keepdims=True)
            best[at:end], score[at:end] = p.argmax(1), p.max(1)
            best[at:end][known == 0] = -1
            at = end
        return best, score


def fit(texts: list[str], labels: list[str], n_landmarks: int = 128, longest: int = 4, n_features: int = 6000, ridge: float = 1e-2) -> KernelModel:
    """Train on texts in memory; landmarks are dealt evenly over the labels, in the order given."""
    names = sorted(set(labels))
    by = {c: [i for i, x in enumerate(labels) if x == c] for c in names}
    marks = [i for c in names for i in by[c][: max(1, n_landmarks // len(names))]]
    grams = []
    for i in marks:
        buf = np.frombuffer(b" " + texts[i].lower().encode() + b" ", np.uint8).astype(np.uint64)
        grams.append(np.unique(np.concatenate([_codes(buf, n) for n in range(1, longest + 1)])))
    codes, df = np.unique(np.concatenate(grams), return_counts=True)
    slots = _slot(codes)
    order = np.lexsort((codes, -df))
    order = order[np.sort(np.unique(slots[order], return_index=True)[1])][:n_features]  # one n-gram a slot, the more frequent
    codes = codes[order]
    slot_of = np.full(SLOTS, -1, np.int16 if n_features < 32768 else np.int32)
    slot_of[_slot(codes)] = np.arange(len(codes))
    model = KernelModel(names, slot_of, codes, longest, np.zeros((len(codes), 1), np.float32), np.zeros((1, len(names))), np.zeros(len(names)))
    x = np.concatenate([model.presence(texts[i : i + 64]) for i in range(0, len(texts), 64)])
    size = np.sqrt(np.maximum(x.sum(1), 1))
    z = x[marks] / size[marks][:, None]
    k = (x @ z.T) / size[:, None]
    val, vec = np.linalg.eigh((z @ z.T).astype(np.float64))
    good = val > val.max() * 1e-6
    root = vec[:, good] / np.sqrt(val[good])
    phi = k.astype(np.float64) @ root
    y = np.where(np.array(labels)[:, None] == np.array(names)[None, :], 1.0, -1.0)
    bias = y.mean(0)
    w = np.linalg.solve(phi.T @ phi + ridge * len(texts) / len(names) * np.eye(phi.shape[1]), phi.T @ (y - bias))
    model.landmarks, model.weights, model.bias = z.T.astype(np.float32), (root @ w).astype(np.float32), bias.astype(np.float32)
    return model


def training_rows(docs: DataFrame, per_label: int, skip_remainder: int | None, id_col="doc_id", text_col="text", lang_col="lang") -> DataFrame:
    """At most per_label rows of each label, by hash of the id, from rows whose crc32(id) mod 4 is not skip_remainder."""
    key = F.crc32(F.col(id_col).cast("string"))
    able = docs.where(F.col(lang_col).isNotNull() & F.col(text_col).isNotNull() & F.col(id_col).isNotNull())
    if skip_remainder is not None:
        able = able.where(key % 4 != skip_remainder)
    w = Window.partitionBy("lang_").orderBy("h", "id_")
    chosen = able.select(F.col(id_col).alias("id_"), F.col(lang_col).alias("lang_"), F.xxhash64(id_col).alias("h")).withColumn("n", F.row_number().over(w)).where(F.col("n") <= per_label)
    ids = [r["id_"] for r in chosen.select("id_").distinct().collect()]  # bounded: per_label ids a label
    return able.where(F.col(id_col).isin(ids)).select(F.col(text_col).alias("text"), F.col(lang_col).alias("lang"), F.xxhash64(id_col).alias("h")).orderBy("h", "lang", "text").limit(len(ids))


def identify(docs: DataFrame, model: KernelModel | None, keep: list[str] | None = None, text_col: str = "text") -> DataFrame:
    """docs' columns `keep` plus lang_pred and score; nothing but the text decides.

    A column of docs with one of the two names gives way to the new one; by default all others are kept.
    """
    keep = [c for c in (docs.columns if keep is None else keep) if c not in ("lang_pred", "score")]
    shipped = docs.sparkSession.sparkContext.broadcast(pickle.dumps(model))
    src = docs.select(*keep, F.col(text_col).alias("__text"))
    fields = [f"`{f.name}` {f.dataType.simpleString()}" for f in docs.select(*keep).schema]

    def run(batches):
        m: KernelModel | None = pickle.loads(shipped.value)
        for batch in batches:
            texts = batch.column(len(keep)).to_pylist()
            able = [i for i, t in enumerate(texts) if t and LETTER.search(t)]
            lang, score = ["und"] * len(texts), [1.0 if m else 0.0] * len(texts)
            if m and able:
                best, p = m.predict([texts[i] for i in able])
                common = int(np.argmax(m.bias))
                for i, b, s in zip(able, best.tolist(), p.tolist()):
                    lang[i], score[i] = (m.labels[b], s) if b >= 0 else (m.labels[common], 1 / len(m.labels))
            out = [batch.column(i) for i in range(len(keep))]
            yield pa.RecordBatch.from_arrays([*out, pa.array(lang, pa.string()), pa.array(score, pa.float64())], names=[*keep, "lang_pred", "score"])

    return src.mapInArrow(C.lean(run), ", ".join([*fields, "lang_pred string", "score double"]))


def train(docs: DataFrame, per_label: int = 300, skip_remainder: int | None = 2, **options) -> KernelModel | None:
    """Fit on a bounded sample (per_label rows a label); None where nothing is labelled."""
    rows = training_rows(docs, per_label, skip_remainder).collect()
    return fit([r["text"] for r in rows], [r["lang"] for r in rows], **options) if rows else None
