"""Quality of texts: logistic regression on hashed word n-grams, trained by follow-the-regularised-leader updates.

Tokens are runs of letters and digits or of other signs. Features are hashes of one to `order` tokens in two views, the lower-cased token
and its shape (letter case, length class, whether it repeats the one before), each occurrence weighing 1 / sqrt(their number), so that a
score is one sparse dot product. Training walks a bounded sample of labelled texts in one task, which can run again elsewhere; scoring
reads each text once with the broadcast weights, whose number is fixed.

Cases: null and empty texts have the intercept as their only feature and get its score; texts are used whole; rows that repeat are
scored each; without labels of both kinds every score is the share of label 1 (0.5 without labels); other columns are ignored.
"""

from __future__ import annotations

import re
import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from focalrules.llm.common import batches_of
from focalrules.llm.labelled import labelled_sample, remainder, within_bytes

_TOKEN = re.compile(r"[^\W_]+|(?:[^\w\s]|_)+")
BITS = 20
_MIX = np.uint64(0x9E3779B97F4A7C15)


def _shape(token: str) -> str:
    if not token[0].isalnum():
        return token[:4]
    kind = "9" if token.isdigit() else "A" if token.isupper() else "a" if token.islower() else "Aa" if token[0].isupper() and token[1:].islower() else "aA"
    return f"{kind}{min(len(token), 24) // 4}"


class _Hashes(dict):
    """token -> hashes of it and of its shape; emptied when it has grown to `most` entries."""

    def __init__(self, most: int = 300_000):
        super().__init__()
        self.most = most

    def __missing__(self, token: str) -> int:
        if len(self) >= self.most:
            self.clear()
        both = zlib.crc32(token.lower().encode()) << 32 | zlib.crc32(_shape(token).encode())
        self[token] = both
        return both


def features(text: str, hashes: _Hashes, order: int = 2, bits: int = BITS) -> np.ndarray:
    """Indices of the n-gram occurrences of a text; index 0 is the intercept, once."""
    tokens = _TOKEN.findall(text)
    ids = np.fromiter(map(hashes.__getitem__, tokens), np.uint64, len(tokens))
    surface, shape = ids >> np.uint64(32), ids & np.uint64(0xFFFFFFFF)
    if len(ids) > 1:
        shape[1:] += (surface[1:] == surface[:-1]).astype(np.uint64) << np.uint64(33)
    parts = [np.zeros(1, np.int64)]
    for view, seed in ((surface, 1), (shape, 2)):
        gram = np.full(len(view), seed, np.uint64)
        for n in range(order):
            gram = (gram[: len(view) - n] * _MIX) ^ view[n:] if n < len(view) else gram[:0]
            mixed = gram * _MIX
            parts.append(((mixed >> np.uint64(64 - bits)) | np.uint64(1)).astype(np.int64) if len(mixed) else parts[0][:0])
    return np.concatenate(parts)


class Ftrl:
    """Per-coordinate follow-the-regularised-leader for logistic loss with L1 and L2 terms."""

    def __init__(self, size: int, alpha: float = 0.5, beta: float = 1.0, l1: float = 0.02, l2: float = 0.1):
        self.z, self.n = np.zeros(size), np.zeros(size)
        self.alpha, self.beta, self.l1, self.l2 = alpha, beta, l1, l2

    def weights(self, at=slice(None)) -> np.ndarray:
        z, n = self.z[at], self.n[at]
        return np.where(np.abs(z) <= self.l1, 0.0, (np.sign(z) * self.l1 - z) / ((self.beta + np.sqrt(n)) / self.alpha + self.l2))

    def learn(self, at: np.ndarray, values: np.ndarray, label: int) -> None:
        w = self.weights(at)
        g = (_sigmoid(float(w @ values)) - label) * values
        n = self.n[at]
        self.z[at] += g - (np.sqrt(n + g * g) - np.sqrt(n)) / self.alpha * w
        self.n[at] = n + g * g


def _sigmoid(x: float) -> float:
    return float(1 / (1 + np.exp(-np.clip(x, -35, 35))))


def _values(found: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    at, counts = np.unique(found, return_counts=True)
    values = counts / np.sqrt(max(len(found) - 1, 1))
    values[at == 0] = 1.0
    return at, values


def fit(sample: DataFrame, order: int = 2, bits: int = BITS, epochs: int = 3, train_bytes: int = 48 << 20) -> tuple[np.ndarray, np.ndarray]:
    """Indices and weights of the features that matter, learned in one task from (text, label) rows, as many as fit into train_bytes."""

    def train(batches):
        hashes, kept = _Hashes(), []
        for text, label in within_bytes(batches, train_bytes):
            at, values = _values(features(text, hashes, order, bits))
            kept.append((at.astype(np.int32), values.astype(np.float32), label))
        share = sum(y for *_, y in kept) / len(kept) if kept else 0.5
        w = np.zeros(1 << bits)
        if 0 < share < 1:
            model, rng = Ftrl(1 << bits), np.random.default_rng(0)
            for _ in range(epochs):
                for i in rng.permutation(len(kept)):
                    model.learn(*kept[i])
            w = model.weights()
        else:
            w[0] = 0.0 if not kept else 6.0 if share else -6.0
        at = np.flatnonzero(w)
        yield pa.RecordBatch.from_arrays([pa.array([at.astype("<i4").tobytes()]), pa.array([w[at].astype("<f4").tobytes()])], names=["at", "w"])

    rows = sample.mapInArrow(train, "at binary, w binary").collect()
    if not rows:
        return np.zeros(0, np.int64), np.zeros(0)
    return np.frombuffer(rows[0].at, "<i4").astype(np.int64), np.frombuffer(rows[0].w, "<f4").astype(np.float64)


def score(docs: DataFrame, model: tuple[np.ndarray, np.ndarray], held_out: Column, keep: list[str], id_col: str = "doc_id", text_col: str = "text", order: int = 2, bits: int = BITS) -> DataFrame:
    """The columns in `keep`, held_out, score and predicted (score >= 0.5) of every row."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    columns = {f"_{i}": x for i, x in enumerate(keep)}

    def run(batches):
        at, found = shared.value
        w, hashes = np.zeros(1 << bits), _Hashes()
        w[at] = found
        for batch in batches:
            for part in batches_of(batch, 256):
                scores = []
                for text in part.column(0).to_pylist():
                    x = features(text, hashes, order, bits)
                    scores.append(_sigmoid(w[0] + float(w[x[1:]].sum()) / np.sqrt(max(len(x) - 1, 1))))
                yield pa.RecordBatch.from_arrays([*part.columns[1:], pa.array(scores, pa.float64()), pa.array([int(x >= 0.5) for x in scores], pa.int32())], names=[*columns, "held_out", "score", "predicted"])

    rows = docs.select(F.coalesce(F.col(text_col), F.lit("")).alias("_text"), *(F.col(x).alias(k) for k, x in columns.items()), held_out.alias("held_out"))
    kinds = ", ".join(f"{k} {rows.schema[k].dataType.simpleString()}" for k in columns)
    return rows.mapInArrow(run, f"{kinds}, held_out boolean, score double, predicted int").withColumnsRenamed(columns)


def classify_quality(docs: DataFrame, labels: DataFrame, keep: list[str] | None = None, modulus: int = 3, held: int = 1, train_rows: int = 8000, label_col: str = "quality", id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Learn from labelled rows whose id's crc32 modulo `modulus` isn't `held`, at most train_rows of them, and score all rows."""
    held_out = remainder(id_col, modulus) == held
    model = fit(labelled_sample(docs, labels, label_col, held_out, train_rows, id_col, text_col))
    return score(docs, model, held_out, keep or [id_col], id_col, text_col)
