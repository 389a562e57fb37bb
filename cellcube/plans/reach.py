"""What queries read from a bounded store, found from the tuples under the queried cells alone.

A cell whose unbound dimensions all take more values inside it than the cap costs more than the cap on each of them,
so its class is kept and read by itself.  Only a dimension with no more values than the cap is followed, to its
children and from there on alike: at most one pass over the tuples a dimension, and no class is written.

Passes give per queried cell and dimension the first few values met; tuples are not sent anywhere.  The queried cells
lie in memory (thousands of queries, or some million cells of ranges).
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import cut
from .count import fields_of
from .spec import NULL_CODE

Cell = tuple[int, int]  # mask, and the bits of its bound dimensions in a packed tuple
#: Tuples that a task looks at together.
CHUNK = 500_000


def span(lo: int, hi: int, low: int | None, width: int) -> tuple[int, int]:
    """The packed values of the codes from lo to hi; empty (1, 0) where there is none."""
    none = lo <= NULL_CODE  # NULL is packed as 0
    first, last = (0, 0) if low is None else (max(1, lo - low + 1), min((1 << width) - 1, hi - low + 1))
    if low is None or first > last:
        return (0, 0) if none else (1, 0)
    return (0 if none else first), last


def _chunks(batches: Iterator[pa.RecordBatch]) -> Iterator[np.ndarray]:
    held, n = [], 0
    for b in batches:
        held.append(b.column(0).to_numpy(zero_copy_only=False))
        n += len(held[-1])
        if n >= CHUNK:
            yield np.concatenate(held)
            held, n = [], 0
    if n:
        yield np.concatenate(held)


def _few(at: np.ndarray, values: np.ndarray, most: int) -> tuple[np.ndarray, np.ndarray]:
    """Distinct (at, value) in order, ``most`` at most of each ``at``."""
    distinct, inner = np.unique(values, return_inverse=True)
    pairs = np.unique(at * len(distinct) + inner)
    at, values = pairs // len(distinct), distinct[pairs % len(distinct)]
    begin = np.flatnonzero(np.r_[True, at[1:] != at[:-1]]) if len(at) else at
    keep = np.arange(len(at)) - np.repeat(begin, np.diff(np.r_[begin, len(at)])) < most
    return at[keep], values[keep]


def _open(tuples: DataFrame, fields: list[int], asked: dict[int, np.ndarray], cap: int) -> tuple[set[Cell], dict[Cell, list[list[Cell]]]]:
    """Cells of ``asked`` (mask: keys in order) that have tuples, and of each the children along dimensions with 2 to ``cap`` values."""
    starts = dict(zip(asked, np.cumsum([0, *map(len, asked.values())]).tolist()))
    unbound = {m: [d for d in range(len(fields)) if not m >> d & 1] for m in asked}
    bits = {m: sum(f for d, f in enumerate(fields) if m >> d & 1) for m in asked}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen = {m: np.zeros(len(k), bool) for m, k in asked.items()}
        more = {m: np.ones(len(k), bool) for m, k in asked.items()}  # some dimension has few values so far
        met = {(m, d): (np.empty(0, np.int64), np.empty(0, np.int64)) for m in asked for d in unbound[m]}
        for rows in _chunks(batches):
            for m, keys in asked.items():
                if not more[m].any():
                    continue
                own = rows & bits[m]
                at = np.minimum(np.searchsorted(keys, own), len(keys) - 1)
                hit = (keys[at] == own) & more[m][at]
                at, some = at[hit], rows[hit]
                if not len(at):
                    continue
                seen[m][at] = True
                full = np.ones(len(keys), bool)
                for d in unbound[m]:
                    a, v = met[m, d]
                    a, v = met[m, d] = _few(np.r_[a, at], np.r_[v, some & fields[d]], cap + 1)
                    full &= np.bincount(a, minlength=len(keys)) > cap
                more[m] = ~full & (len(unbound[m]) > 0)
                if not unbound[m]:
                    more[m] = ~seen[m]
        for m, flags in seen.items():
            at = np.flatnonzero(flags)
            parts = [(at, -1, np.zeros(len(at), np.int64)), *[(met[m, d][0], d, met[m, d][1]) for d in unbound[m]]]
            for a, d, v in parts:
                if len(a):
                    yield pa.RecordBatch.from_arrays([pa.array(a + starts[m], pa.int64()), pa.array(np.full(len(a), d), pa.int32()), pa.array(v, pa.int64())], ["cell", "dim", "value"])

    found = tuples.mapInArrow(run, "cell bigint, dim int, value bigint").groupBy("cell", "dim").agg(F.collect_set("value").alias("values"))
    cells = [(m, k) for m, keys in asked.items() for k in keys.tolist()]
    there, children = set(), {}
    for i, d, values in found.filter(f"dim = -1 OR size(values) BETWEEN 2 AND {cap}").collect():
        if d < 0:
            there.add(cells[i])
        else:
            m, k = cells[i]
            children.setdefault(cells[i], []).append([(m | 1 << d, k | v) for v in values])
    return there, children


def costs(tuples: DataFrame, starts: list[int], cap: int, cells: Iterable[Cell]) -> dict[Cell, int]:
    """Values read for each of ``cells`` that has tuples, by the selection of ``cap`` where any unbound dimension may be drilled."""
    fields, asked = fields_of(starts), set(cells)
    there: set[Cell] = set()
    children: dict[Cell, list[list[Cell]]] = {}
    new = asked
    while new:
        by: dict[int, list[int]] = {}
        for m, k in new:
            by.setdefault(m, []).append(k)
        found, drills = _open(tuples, fields, {m: np.array(sorted(k), np.int64) for m, k in by.items()}, cap)
        there |= found
        children |= drills
        new = {c for ways in drills.values() for way in ways for c in way} - there
    read: dict[Cell, int] = {}
    for cell in sorted(there, key=lambda c: -c[0].bit_count()):
        least = min((sum(read[c] for c in way) for way in children.get(cell, ())), default=cap + 1)
        read[cell] = 1 if least > cap else least
    return {c: read[c] for c in asked & there}


def ranges_met(tuples: DataFrame, starts: list[int], ranges: list[dict[int, tuple[int, int]]]) -> tuple[dict[Cell, int], int]:
    """The cells that ``ranges`` (of each query, by bound dimension: first and last packed value) ask for and how many queries ask, and how many queries meet any.

    A query looks at the tuples of its narrowest range only.
    """
    fields = fields_of(starts)
    masks = [sum(1 << d for d in r) for r in ranges]
    used = sorted({d for r in ranges for d in r})

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        met: list[np.ndarray] = [np.empty(0, np.int64)] * len(ranges)
        for rows in _chunks(batches):
            values = {d: (rows & fields[d]) >> starts[d] for d in used}
            order = {d: np.argsort(v) for d, v in values.items()}
            sorted_ = {d: v[order[d]] for d, v in values.items()}
            for q, bound in enumerate(ranges):
                ends = {d: (np.searchsorted(sorted_[d], lo), np.searchsorted(sorted_[d], hi, "right")) for d, (lo, hi) in bound.items()}
                d = min(ends, key=lambda d: ends[d][1] - ends[d][0])
                at = order[d][ends[d][0] : max(ends[d])]
                for e, (lo, hi) in bound.items():
                    if e != d and len(at):
                        at = at[(values[e][at] >= lo) & (values[e][at] <= hi)]
                if len(at):
                    met[q] = np.union1d(met[q], rows[at] & sum(fields[d] for d in bound))
        for q, keys in enumerate(met):
            if len(keys):
                yield pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), q), pa.int32()), pa.array(np.full(len(keys), masks[q]), pa.int32()), pa.array(keys, pa.int64())], ["q", "mask", "key"])

    hits = cut(tuples.mapInArrow(run, "q int, mask int, key bigint").distinct(), "hits")
    matched = hits.select("q").distinct().count()
    return {(m, k): n for m, k, n in hits.groupBy("mask", "key").count().collect()}, matched
