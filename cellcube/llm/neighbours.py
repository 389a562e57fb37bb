"""Quality by nearest-neighbour voting in a latent-semantic space.

Terms of a text: trigrams of byte classes (shape), hashed words, and bins of
its share of distinct words and lines.  Term counts are damped, weighted by
inverse document frequency and normalised; a truncated SVD of the labelled
sample gives the latent space.  The labelled vectors are broadcast (their
number is bounded by ``most``); every document is compared with all of them
by exact cosine products in blocks, and the nearest vote, each with its
similarity as weight.

Defined cases: null and empty texts, and texts without any known term, get
the share of label 1; ties among neighbours go to the earlier sample row;
without labelled rows every score is 0.5.
"""

from __future__ import annotations

import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_text
from .sampling import fold_of, sample_texts

SHAPES, WORDS, BINS = 16**3, 4096, 24
TERMS = SHAPES + WORDS + BINS
#: Labelled vectors that are broadcast at most; latent dimensions; voters.
SAMPLE, DIMENSIONS, VOTERS = 4000, 48, 15
BLOCK = 256
_CLASS = np.array([2 if 48 <= c <= 57 else 1 if 65 <= c <= 90 else 0 if 97 <= c <= 122 else 3 if c == 32 else 4 if c == 10 else 5 if c == 46 else 6 if c == 44 else 7 if c == 33 else 8 if c == 63 else 9 if c in b"#*$%&" else 10 if c == 124 else 12 if c >= 128 else 13 if c < 32 else 11 for c in range(256)], np.uint16)
_hashes: dict[str, int] = {}


def _word(w: str) -> int:
    found = _hashes.get(w)
    if found is None:
        if len(_hashes) > 300_000:
            _hashes.clear()
        found = _hashes[w] = SHAPES + zlib.crc32(w.encode("utf-8", "surrogatepass")) % WORDS
    return found


def term_counts(text: str | None) -> np.ndarray:
    out = np.zeros(TERMS, np.float32)
    if not text:
        return out
    c = _CLASS[np.frombuffer(text.encode("utf-8", "surrogatepass"), np.uint8)]
    if len(c) >= 3:
        out[:SHAPES] = np.bincount((c[:-2] << 8) | (c[1:-1] << 4) | c[2:], minlength=SHAPES)
    words = text.split()
    if words:
        own = Counter(words)
        np.add.at(out, [_word(w) for w in own], np.fromiter(own.values(), np.float32, len(own)))
        lines = [x for x in text.split("\n") if x]
        out[SHAPES + WORDS + min(11, int(12 * len(own) / len(words)))] += 8
        out[SHAPES + WORDS + 12 + min(11, int(12 * len(set(lines)) / max(1, len(lines))))] += 8
    return out


class Model:
    def __init__(self, idf, basis, vectors, labels, prior):
        self.idf, self.basis, self.vectors, self.labels, self.prior = idf, basis, vectors, labels, prior

    def embed(self, texts: list[str | None]) -> np.ndarray:
        x = np.stack([term_counts(t) for t in texts]) if texts else np.zeros((0, TERMS), np.float32)
        return _unit(_unit(np.log1p(x) * self.idf) @ self.basis)

    def score(self, texts: list[str | None]) -> np.ndarray:
        out = np.full(len(texts), self.prior)
        if self.vectors is None:
            return out
        k = min(VOTERS, len(self.labels))
        for at in range(0, len(texts), BLOCK):
            z = self.embed(texts[at : at + BLOCK])
            cosine = z @ self.vectors.T
            near = np.sort(np.argpartition(-cosine, k - 1, axis=1)[:, :k], axis=1)
            weight = np.maximum(np.take_along_axis(cosine, near, 1), 0) ** 4
            total = weight.sum(1)
            voted = (weight * self.labels[near]).sum(1)
            out[at : at + BLOCK] = np.where(total > 1e-9, voted / np.maximum(total, 1e-9), self.prior)
        return np.clip(out, 0.0, 1.0)


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


def fit(sample: list[tuple[str, object]], seed: int = 7) -> Model:
    labels = np.array([float(y) for _, y in sample])
    if not len(labels):
        return Model(None, None, None, labels, 0.5)
    x = np.stack([term_counts(t) for t, _ in sample])
    idf = (np.log((1 + len(x)) / (1 + (x > 0).sum(0))) + 0.1).astype(np.float32)
    np.log1p(x, out=x)
    x *= idf
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    width = min(DIMENSIONS, *x.shape)
    q = np.random.default_rng(seed).standard_normal((TERMS, width + 12)).astype(np.float32)
    for _ in range(3):  # range finder with power steps, then the exact SVD of the small remainder
        q, _ = np.linalg.qr(x.T @ (x @ q))
    _, _, vt = np.linalg.svd(x @ q, full_matrices=False)
    basis = (q @ vt.T[:, :width]).astype(np.float32)
    return Model(idf, basis, _unit(x @ basis), labels, float(labels.mean()))


def learn(docs: DataFrame, labels: DataFrame, *, held: tuple[int, int] = (5, 0), most: int = SAMPLE) -> Model:
    marks = labels.filter(~fold_of("doc_id", *held)).select("doc_id", F.col("quality").alias("label"))
    return fit(sample_texts(docs, marks, most=most))


def score(docs: DataFrame, model: Model, *, held: tuple[int, int] = (5, 0), cutoff: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def step(texts):
        return {"score": pa.array(sent.value.score(texts), pa.float64())}

    scored = map_text(docs, ["doc_id"], "text", step, "score double")
    return scored.select("doc_id", fold_of("doc_id", *held).alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"))
