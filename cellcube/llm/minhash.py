"""Near-duplicate documents by min-max hashing.

A document's set holds its distinct 5-word shingles as 64-bit hashes.  Each of
``PERMUTATIONS`` hash functions is evaluated once per shingle and both its
minimum and its maximum are kept: twice as many signature values as
evaluations, each an unbiased estimate of the Jaccard similarity.  Bands of
``ROWS`` values become bucket keys; 32 bands of 4 miss a pair of similarity
0.75 with a probability of 5e-6, and less for closer pairs.

Documents with equal sets are one class from the start.  In a bucket each class
is first compared with the smallest one, on the full sets (see ``components``).
Where that does not connect a bucket, its documents meet again on their rarest
shingles: in an order of all shingles by frequency, two sets that share enough
share one of the first few (how many follows from both sizes), so this loses no
pair, and near copies that are not linked, each with shingles of its own, do
not meet.  Large groups never unfold into pairs while every link is found.

Defined cases: null or blank texts have an empty set, are linked with nothing
and kept; texts of fewer than five words have their whole word sequence as
one shingle; any length; repeated rows of an id are the same document; rows
without an id have no component and are kept; an empty table gives an empty one.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, map_text
from .components import components, link_buckets

PERMUTATIONS, ROWS, WIDTH = 64, 4, 5
#: Ratio of the bounds of a class of set sizes, within which the number of first shingles is the same.
RATIO = 1.06
_LOWER = bytes(c + 32 if 65 <= c <= 90 else c for c in range(256))
_BASE, _U = 0x9E3779B97F4A7C15 | 1, np.uint64
_INVERSE = pow(_BASE, -1, 1 << 64)
_rng = np.random.default_rng(20240229)
_A = _rng.integers(1, 1 << 63, PERMUTATIONS, np.uint64) * _U(2) + _U(1)
_B = _rng.integers(0, 1 << 63, PERMUTATIONS, np.uint64)
_C = _rng.integers(1, 1 << 63, ROWS, np.uint64) * _U(2) + _U(1)
_powers: dict[str, np.ndarray] = {}


def _power_table(n: int) -> tuple[np.ndarray, np.ndarray]:
    """Powers of the base and of its inverse modulo 2^64, at least n of each."""
    if len(_powers.get("up", ())) < n:
        size = 1 << max(16, n.bit_length())
        for name, base in (("up", _BASE), ("down", _INVERSE)):
            t = np.full(size, base, np.uint64)
            t[0] = 1
            _powers[name] = np.multiply.accumulate(t)
    return _powers["up"], _powers["down"]


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(30))) * _U(0xBF58476D1CE4E5B9)
    x = (x ^ (x >> _U(27))) * _U(0x94D049BB133111EB)
    return x ^ (x >> _U(31))


def shingles(text: str | None, width: int = WIDTH) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the word shingles.

    One polynomial prefix sum over the bytes gives the hash of every stretch of words by two look-ups.
    """
    words = (text or "").encode("utf-8", "surrogatepass").translate(_LOWER).split()
    if not words:
        return np.empty(0, np.uint64)
    raw = np.frombuffer(b" ".join(words) + b" ", np.uint8)
    up, down = _power_table(len(raw))
    total = np.zeros(len(raw) + 1, np.uint64)
    np.cumsum((raw.astype(np.uint64) + _U(1)) * up[: len(raw)], out=total[1:])
    ends = np.flatnonzero(raw == 32)
    starts = np.concatenate([[0], ends[:-1] + 1])
    n = max(1, len(words) - width + 1)
    first, last = starts[:n], ends[min(width, len(words)) - 1 :][:n]
    return np.unique(_mix((total[last] - total[first]) * down[first] + (last - first).astype(np.uint64)))


def bands(own: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Bucket keys of a set, bands of minima before those of maxima, and the values that make up each."""
    lo, hi = np.full(PERMUTATIONS, np.iinfo(np.uint64).max, np.uint64), np.zeros(PERMUTATIONS, np.uint64)
    for at in range(0, len(own), 4096):
        v = _A[:, None] * own[None, at : at + 4096] + _B[:, None]
        np.minimum(lo, v.min(1), out=lo)
        np.maximum(hi, v.max(1), out=hi)
    values = _mix(np.concatenate([lo, hi])).reshape(-1, ROWS)
    return _mix((values * _C).sum(1, dtype=np.uint64) + np.arange(len(values), dtype=np.uint64)).view(np.int64), values


def _lists(found: list[np.ndarray]) -> pa.ListArray:
    offsets = np.concatenate([[0], np.cumsum([len(x) for x in found])]).astype(np.int32)
    return pa.ListArray.from_arrays(pa.array(offsets), pa.array(np.concatenate(found) if found else np.empty(0, np.int64)))


def signatures(docs: DataFrame, doc_id: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, two 64-bit fingerprints of the set, and its bucket keys."""

    def step(texts):
        sets = [shingles(t) for t in texts]
        return {
            "n_shingles": pa.array([len(s) for s in sets], pa.int64()),
            "f1": pa.array(np.array([s.sum(dtype=np.uint64) for s in sets], np.uint64).view(np.int64)),
            "f2": pa.array(np.array([_mix(s).sum(dtype=np.uint64) for s in sets], np.uint64).view(np.int64)),
            "bands": _lists([bands(s)[0] if len(s) else np.empty(0, np.int64) for s in sets]),
        }

    return map_text(docs, [doc_id], text, step, "n_shingles bigint, f1 bigint, f2 bigint, bands array<bigint>")


def _sets(docs: DataFrame, ids: DataFrame) -> DataFrame:
    """id, own: the shingles of the documents in ``ids`` (column id), one row each."""
    picked = docs.select(F.col("doc_id").alias("id"), "text").join(ids, "id", "left_semi")
    return map_text(picked, ["id"], "text", lambda texts: {"own": _lists([shingles(t).view(np.int64) for t in texts])}, "own array<bigint>").dropDuplicates(["id"])


def _common(percent: int, x: str, y: str) -> str:
    """Shingles that sets of sizes x and y must share at least."""
    return f"CAST(ceil({percent} * ({x} + {y}) / {100 + percent}) AS BIGINT)"


def _rarest(sets: DataFrame, rows: DataFrame, percent: int) -> tuple[DataFrame, str]:
    """key, id, place: the first shingles of the documents in ``rows`` by ascending frequency, for each size of partner."""
    each = sets.join(rows.select("id").distinct(), "id", "left_semi").select("id", F.size("own").cast("bigint").alias("size"), F.explode("own").alias("shingle"))
    # a shingle of one document alone takes its place in the order and is never looked up
    often = each.groupBy("shingle").agg(F.count("*").alias("df")).filter("df > 1")
    placed = each.join(often, "shingle", "left").groupBy("id", "size").agg(F.sort_array(F.collect_list(F.struct(F.coalesce("df", F.lit(1)).alias("df"), "shingle"))).alias("own"))
    of = lambda n: f"CAST(floor(ln({n}) / {np.log(RATIO)} + 1e-9) AS INT)"
    least = percent / 100
    # sizes that a partner may have, by class; in the class of the partner the smallest size decides
    partner = placed.withColumn("own_class", F.expr(of("size"))).withColumn("class", F.explode(F.expr(f"sequence({of(f'greatest(1, size * {least})')}, {of(f'size / {least}')})")))
    other = f"greatest(pow({RATIO}, class) - 1e-6, size * {least} - 1e-6)"
    partner = partner.withColumn("first", F.expr(f"size - ceil({percent} * (size + {other}) / {100 + percent} - 1e-6) + 1")).filter("first > 0")
    found = partner.select("id", "own_class", "class", F.posexplode(F.expr("slice(own, 1, CAST(first AS INT))")).alias("place", "s")).filter("s.df > 1")
    key = F.xxhash64("s.shingle", F.least("own_class", "class"), F.greatest("own_class", "class"))
    condition = f"x_place <= x_n - {_common(percent, 'x_n', 'y_n')} AND y_place <= y_n - {_common(percent, 'x_n', 'y_n')}"
    return found.select(key.alias("key"), "id", "place"), condition


def _confirmed(percent: int):
    def confirm(pairs: DataFrame, sets: DataFrame) -> DataFrame:
        both = pairs.join(sets.toDF("b", "of_b"), "b").join(sets.toDF("a", "of_a"), "a")
        held = f"{100 + percent} * CAST(size(array_intersect(of_a, of_b)) AS BIGINT) >= {percent} * (CAST(size(of_a) AS BIGINT) + size(of_b))"
        return both.filter(held).select("a", "b")

    return confirm


def near_duplicates(docs: DataFrame, *, percent: int = 75) -> DataFrame:
    """doc_id, n_shingles, component_id (smallest doc_id reachable over links), kept, for every row of ``docs``."""
    sig = cut(signatures(docs), "signatures")
    key = ["n_shingles", "f1", "f2"]
    classes = cut(sig.filter("n_shingles > 0").groupBy(*key).agg(F.min("doc_id").alias("rep")), "classes")
    reps = sig.join(classes.withColumnRenamed("rep", "doc_id"), [*key, "doc_id"], "left_semi").dropDuplicates(["doc_id"])
    reps = cut(reps.select(F.col("doc_id").alias("id"), "n_shingles", "bands"), "representatives")
    members = reps.select(F.explode("bands").alias("bucket"), "id")
    traits = reps.select("id", F.col("n_shingles").alias("n"))
    links = link_buckets(
        members, traits, lambda x, y: f"100 * least({x}_n, {y}_n) >= {percent} * greatest({x}_n, {y}_n)",
        lambda ids: cut(_sets(docs, ids), "sets"), lambda sets, ids: sets.join(ids, "id", "left_semi"), _confirmed(percent),
        lambda sets, rows: _rarest(sets, rows, percent),
    )
    comp = components(links).withColumnRenamed("id", "rep")
    named = classes.join(comp, "rep", "left").select(*key, F.coalesce("component", "rep").alias("component_id"))
    out = sig.select("doc_id", *key).join(named, key, "left")
    own = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", own.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def keep_one(docs: DataFrame, *, percent: int = 75) -> DataFrame:
    """The rows of ``docs`` (all columns) whose document stands for its group; rows without an id stay."""
    gone = near_duplicates(docs, percent=percent).filter(~F.col("kept")).select("doc_id").distinct()
    return docs.join(gone, "doc_id", "left_anti").select(*docs.columns)
