"""Toxicity by compression distance.

Two zstandard dictionaries are trained: one on windows of ordinary text, one
on the distilled vocabulary of toxic text (words whose document frequency in
toxic documents stands out, every kept document weighing the same), both from
the half of the sample that the calibration does not see.  Both
serve as raw prefixes: "ordinary" and "toxic before ordinary", so that a
window costs the same under both unless it repeats toxic material.  Every
window of a whole text is compressed under both; the saved bytes of its
windows (largest, three largest, mean) pass through a logistic calibration
fitted on the training sample.

Defined cases: null and empty texts are one empty window and get its score;
without toxic or without ordinary training rows every score is the share of
label 1 (0 if there are no rows); repeated rows score alike.
"""

from __future__ import annotations

import math
import random
from collections import Counter
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
import zstandard
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import map_text
from .sampling import fold_of, sample_texts

#: Words of a window, and the compression level (a strategy that also finds short matches).
WINDOW, LEVEL = 12, 6
#: Labelled rows of each class that the dictionaries are fitted on, at most.
SAMPLE = 2500
ORDINARY_BYTES, TOXIC_BYTES = 32768, 4096


def windows(text: str | None) -> list[bytes]:
    words = (text or "").lower().split()
    return [" ".join(words[i : i + WINDOW]).encode("utf-8", "surrogatepass") for i in range(0, max(1, len(words)), WINDOW)]


def _distinct(texts: Iterable[str]) -> list[str]:
    """Texts of which less than half the 3-word shingles occur in an earlier one: copies must not vote twice."""
    seen: set[int] = set()
    kept = []
    for t in texts:
        w = t.lower().split()
        own = {hash(tuple(w[i : i + 3])) for i in range(max(1, len(w) - 2))}
        if 2 * len(own & seen) < len(own):
            kept.append(t)
        seen |= own
    return kept


def _standing_out(toxic: list[str], ordinary: list[str], z: float = 4.0, ratio: float = 4.0) -> dict[str, float]:
    a, b = (Counter(w for t in ts for w in set(t.lower().split())) for ts in (toxic, ordinary))
    na, nb, out = len(toxic), len(ordinary), {}
    for w, x in a.items():
        y = b.get(w, 0)
        p = (x + y) / (na + nb)
        se = math.sqrt(p * (1 - p) * (1 / na + 1 / nb))
        if x >= 3 and se and x / na >= ratio * y / nb and (x / na - y / nb) / se >= z:
            out[w] = (x / na - y / nb) / se
    return out


def _trained(size: int, samples: list[bytes]) -> bytes:
    """A dictionary's content; samples too few for training are used as they are."""
    try:
        return zstandard.train_dictionary(size, samples).as_bytes()
    except zstandard.ZstdError:
        return b" ".join(dict.fromkeys(samples))[-size:]


class Model:
    """Dictionary contents and the calibration; a few tens of kilobytes, broadcast."""

    def __init__(self, ordinary: bytes, toxic: bytes, weights: np.ndarray | None, prior: float):
        self.ordinary, self.toxic, self.weights, self.prior = ordinary, toxic, weights, prior
        self._pair = None

    def __getstate__(self):
        return self.__dict__ | {"_pair": None}

    def _compressor(self, content: bytes):
        d = zstandard.ZstdCompressionDict(content, dict_type=zstandard.DICT_TYPE_RAWCONTENT)
        d.precompute_compress(level=LEVEL)
        return zstandard.ZstdCompressor(level=LEVEL, dict_data=d, write_content_size=False, write_checksum=False, write_dict_id=False).compress

    def features(self, text: str | None) -> tuple[float, ...]:
        if self._pair is None:
            self._pair = self._compressor(self.ordinary), self._compressor(self.toxic + self.ordinary)
        plain, marked = self._pair
        saved = sorted((len(plain(w)) - len(marked(w)) for w in windows(text)), reverse=True)
        n = len(saved)
        return 1.0, saved[0], sum(saved[:3]), sum(saved) / n, math.log(n)

    def score(self, texts: list[str | None]) -> np.ndarray:
        if self.weights is None:
            return np.full(len(texts), self.prior)
        x = np.array([self.features(t) for t in texts], float).reshape(len(texts), 5)
        return 1 / (1 + np.exp(-np.clip(x @ self.weights, -30, 30)))


def _logistic(x: np.ndarray, y: np.ndarray, w: np.ndarray, ridge: float = 1e-2) -> np.ndarray:
    """Newton steps for a weighted logistic regression."""
    beta = np.zeros(x.shape[1])
    for _ in range(30):
        p = 1 / (1 + np.exp(-np.clip(x @ beta, -30, 30)))
        h = (x * (w * p * (1 - p))[:, None]).T @ x + ridge * np.eye(x.shape[1])
        step = np.linalg.solve(h, x.T @ (w * (y - p)) - ridge * beta)
        beta += step
        if np.abs(step).max() < 1e-8:
            break
    return beta


def fit(sample: list[tuple[str, object]], share: float | None = None, seed: int = 7) -> Model:
    """``share``: part of label 1 among all labelled rows; the sample is weighted to it."""
    toxic, ordinary = [t for t, y in sample if y == 1], [t for t, y in sample if y == 0]
    prior = share if share is not None else len(toxic) / len(sample) if sample else 0.0
    if not toxic or not ordinary:
        return Model(b"", b"", None, prior)
    r = random.Random(seed)
    kept, plain = _distinct(toxic), _distinct(ordinary)
    # one part of the sample makes the dictionaries, the other calibrates: both see texts they were not built on
    half = lambda ts: (ts[::2], ts[1::2]) if len(ts) > 20 else (ts, ts)
    (t_make, t_set), (o_make, o_set) = half(kept), half(plain)
    words = _standing_out(t_make, o_make)
    cut = [w for t in o_make for w in windows(t)]
    r.shuffle(cut)
    marks = [f" {w} ".encode("utf-8", "surrogatepass") for w in words] * 40 or [w for t in t_make for w in windows(t)]
    r.shuffle(marks)
    model = Model(_trained(ORDINARY_BYTES, cut[:80_000]), _trained(TOXIC_BYTES, marks), None, prior)
    x = np.array([model.features(t) for t in t_set + o_set], float)
    y = np.array([1.0] * len(t_set) + [0.0] * len(o_set))
    weights = np.where(y == 1, prior / len(t_set), (1 - prior) / len(o_set)) * len(y)
    model.weights = _logistic(x, y, weights)
    return model


def learn(docs: DataFrame, labels: DataFrame, *, held: tuple[int, int] = (4, 2), most: int = SAMPLE) -> Model:
    """A model from the labelled rows outside the held-out fold, at most ``most`` of each class."""
    marks = labels.filter(~fold_of("doc_id", *held)).select("doc_id", F.col("toxic").alias("label"))
    share = marks.agg(F.avg("label")).first()[0] or 0.0
    return fit(sample_texts(docs, marks, most=most, by_class=True), share)


def score(docs: DataFrame, model: Model, *, held: tuple[int, int] = (4, 2), cutoff: float = 0.3) -> DataFrame:
    """doc_id, held_out, score, predicted for every row."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def step(texts):
        return {"score": pa.array(sent.value.score(texts), pa.float64())}

    scored = map_text(docs, ["doc_id"], "text", step, "score double")
    return scored.select("doc_id", fold_of("doc_id", *held).alias("held_out"), "score", (F.col("score") >= cutoff).cast("int").alias("predicted"))


def reject(docs: DataFrame, model: Model, *, cutoff: float = 0.3) -> DataFrame:
    """The rows of ``docs`` (all columns) that score below ``cutoff``."""
    sent = docs.sparkSession.sparkContext.broadcast(model)

    def keep(batches):
        for b in batches:
            texts = b.column(b.schema.get_field_index("text")).to_pylist()
            yield b.filter(pa.array(sent.value.score(texts) < cutoff, pa.bool_()))

    return docs.mapInArrow(keep, docs.schema)
