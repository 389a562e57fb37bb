"""Language identification by nearest centroids.

A text becomes a normalised TF-IDF vector of hashed byte trigrams of its
lower-cased letters (other characters are one space).  Each language has
several centroids, found by spherical k-means on the training sample; the
nearest centroid by cosine gives the language.  A text farther from it than
nearly all training texts of that language is marked ``rejected``.

Defined cases: null texts and texts without a letter are ``und`` with score
0; without training rows every text is ``und``; ties go to the first language
in alphabetical order.
"""

from __future__ import annotations

import re

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_text
from .sampling import fold_of, sample_texts

GRAMS = 8192
#: Training rows of each language at most; centroids of each; the share of training texts inside the radius.
SAMPLE, CENTROIDS, INSIDE = 700, 3, 0.995
BLOCK = 256
UNKNOWN = "und"
_LETTER = re.compile(r"[^\W\d_]")
_FOLD = bytes(c if 97 <= c <= 122 or c >= 128 else 32 for c in range(256))


def gram_counts(text: str) -> np.ndarray:
    raw = b" " + b" ".join(text.lower().encode("utf-8", "surrogatepass").translate(_FOLD).split()) + b" "
    b = np.frombuffer(raw, np.uint8).astype(np.uint32)
    if len(b) < 3:
        return np.zeros(GRAMS, np.float32)
    mixed = ((b[:-2] << 16) | (b[1:-1] << 8) | b[2:]) * np.uint32(2654435761)
    return np.bincount(mixed >> np.uint32(19), minlength=GRAMS).astype(np.float32)


def _unit(x: np.ndarray) -> np.ndarray:
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)


class Model:
    def __init__(self, idf, centroids, owner, languages, radius):
        self.idf, self.centroids, self.owner, self.languages, self.radius = idf, centroids, owner, languages, radius

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray, list[bool]]:
        langs, scores, far = [UNKNOWN] * len(texts), np.zeros(len(texts)), [False] * len(texts)
        known = [i for i, t in enumerate(texts) if t and _LETTER.search(t)] if self.languages else []
        for at in range(0, len(known), BLOCK):
            part = known[at : at + BLOCK]
            cosine = _unit(np.log1p(np.stack([gram_counts(texts[i]) for i in part])) * self.idf) @ self.centroids.T
            best = cosine.argmax(1)
            for i, c, k in zip(part, cosine, best, strict=True):
                langs[i], scores[i] = self.languages[self.owner[k]], min(1.0, max(0.0, float(c[k])))
                far[i] = bool(1 - c[k] > self.radius[self.owner[k]])
        return langs, scores, far


def _clusters(x: np.ndarray, k: int, rng: np.random.Generator) -> np.ndarray:
    """Spherical k-means, seeded with far apart rows."""
    centres = x[[int(rng.integers(len(x)))]]
    while len(centres) < min(k, len(x)):
        centres = np.vstack([centres, x[[int((x @ centres.T).max(1).argmin())]]])
    for _ in range(12):
        mine = (x @ centres.T).argmax(1)
        centres = _unit(np.stack([x[mine == j].sum(0) if (mine == j).any() else centres[j] for j in range(len(centres))]))
    return centres


def fit(sample: list[tuple[str, str]], seed: int = 7) -> Model:
    sample = [(t, y) for t, y in sample if t and _LETTER.search(t)]
    languages = sorted({y for _, y in sample})
    if not languages:
        return Model(None, None, None, [], None)
    x = np.stack([gram_counts(t) for t, _ in sample])
    idf = (np.log((1 + len(x)) / (1 + (x > 0).sum(0))) + 0.1).astype(np.float32)
    np.log1p(x, out=x)
    x *= idf
    x /= np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9)
    y = np.array([languages.index(v) for _, v in sample])
    means = _unit(np.stack([x[y == j].sum(0) for j in range(len(languages))]))
    sound = (x @ means.T).argmax(1) == y  # texts nearer to another language's mean carry a wrong label
    keep = sound | ~np.isin(y, y[sound])
    x, y = x[keep], y[keep]
    rng, centres, owner, radius = np.random.default_rng(seed), [], [], []
    for j in range(len(languages)):
        own = x[y == j]
        c = _clusters(own, CENTROIDS, rng)
        centres.append(c)
        owner += [j] * len(c)
        radius.append(float(np.quantile(1 - (own @ c.T).max(1), INSIDE)))
    return Model(idf, np.vstack(centres).astype(np.float32), owner, languages, radius)


def learn(docs: DataFrame, *, held: tuple[int, int] = (4, 2), most: int = SAMPLE) -> Model:
    marks = docs.filter(F.col("lang").isNotNull() & ~fold_of("doc_id", *held)).select("doc_id", F.col("lang").alias("label"))
    return fit(sample_texts(docs, marks, most=most, by_class=True))


def predict(docs: DataFrame, model: Model, *, held: tuple[int, int] = (4, 2)) -> DataFrame:
    """doc_id, held_out, lang_pred, score, rejected for every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def step(texts):
        langs, scores, far = sent.value.predict(texts)
        return {"lang_pred": pa.array(langs, pa.string()), "score": pa.array(scores, pa.float64()), "rejected": pa.array(far, pa.bool_())}

    found = map_text(docs, ["doc_id"], "text", step, "lang_pred string, score double, rejected boolean")
    return found.select("doc_id", fold_of("doc_id", *held).alias("held_out"), "lang_pred", "score", "rejected")
