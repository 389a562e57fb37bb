"""Sizes and costs of a selection for several caps, without writing cells, edges or classes.

Every drill of a class leads to subsets of the tuples it covers, so costs of all cells that bind dimension j follow
from the tuples with one value of j.  The tuples are dealt once per dimension by its value, and each task counts the
classes whose first bound dimension is that one.

Only cells over several tuples are formed.  A cell over one tuple costs 1, and the tuples of a cell that lie in none
of its children over several are its children over one; the base tuples themselves are the classes of the finest level.

A tuple is one number: the codes, less the smallest of their dimension, side by side in 63 bits.
"""

from __future__ import annotations

import gc
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..sources.shared import cut
from .spec import NULL_CODE, CubeSpec, encode

#: Tuples that a task is dealt, on average.
TASK_TUPLES = 150_000
#: One row a task, part and cap.
_SCHEMA = "prefix int, cap int, n_classes bigint, kept bigint, total_cost bigint, max_cost bigint, less bigint, bits bigint, common bigint"


def ranges(coded: DataFrame, spec: CubeSpec) -> tuple[list[int], list[int | None]] | None:
    """The first bit of each dimension and of the end, and the smallest code of each (None: only NULL); None where 63 bits do not do."""
    known = [F.when(F.col(k) != NULL_CODE, F.col(k)) for k in spec.keys]
    ends = coded.agg(*[f(k) for k in known for f in (F.min, F.max)]).first()  # two numbers a dimension
    starts, lows = [0], []
    for lo, hi in zip(ends[::2], ends[1::2], strict=True):
        width = 1 if lo is None else (hi - lo + 1).bit_length()
        if starts[-1] + width > 63:
            return None
        starts.append(starts[-1] + width)
        lows.append(lo)
    return starts, lows


def number(spec: CubeSpec, starts: list[int], lows: list[int | None]) -> Column:
    """k0.. as one number; 0 is the NULL value of a dimension."""
    out = F.lit(0).cast("bigint")
    for k, at, lo in zip(spec.keys, starts, lows):
        own = F.lit(0).cast("bigint") if lo is None else F.when(F.col(k) == NULL_CODE, F.lit(0).cast("bigint")).otherwise(F.col(k) - lo + 1)
        out = out + F.shiftleft(own, at)
    return out


def codes(spec: CubeSpec, starts: list[int], lows: list[int | None]) -> list[Column]:
    """k0.. of the number ``tuple``."""
    out = []
    for i, (k, lo) in enumerate(zip(spec.keys, lows, strict=True)):
        own = F.shiftright("tuple", starts[i]).bitwiseAND(F.lit((1 << starts[i + 1] - starts[i]) - 1))
        out.append(F.when(own == 0, F.lit(NULL_CODE)).otherwise(own + (0 if lo is None else lo - 1)).alias(k))
    return out


def pack(base: DataFrame, spec: CubeSpec) -> tuple[DataFrame, list[int]] | None:
    """tuple: the distinct tuples as numbers, and the first bit of each dimension and of the end; None where 63 bits do not do."""
    coded = encode(base, CubeSpec(spec.name, spec.dims, ()))
    found = ranges(coded, spec)
    if found is None:
        return None
    return cut(coded.select(number(spec, *found).alias("tuple")).distinct(), "tuples"), found[0]


def fields_of(starts: list[int]) -> list[int]:
    """The bits of each dimension."""
    return [((1 << b) - 1) ^ ((1 << a) - 1) for a, b in zip(starts, starts[1:])]


def first_dims(tuples: DataFrame, starts: list[int], n: int) -> DataFrame:
    """The distinct tuples over the first n dimensions."""
    return cut(tuples.select(F.col("tuple").bitwiseAND(F.lit((1 << starts[n]) - 1)).alias("tuple")).distinct(), "tuples")


def _differ(rows: np.ndarray, at: np.ndarray) -> np.ndarray:
    """The bits that differ inside each run of rows that begins at ``at``."""
    return np.bitwise_or.reduceat(rows, at) ^ np.bitwise_and.reduceat(rows, at)


def _old_differ(rows: np.ndarray, at: np.ndarray, old: int) -> np.ndarray:
    """The same among the rows with the bit ``old``; none where a run has no such row."""
    own = (rows & old) != 0
    some = np.logical_or.reduceat(own, at)
    return np.where(some, np.bitwise_or.reduceat(np.where(own, rows, 0), at) ^ np.bitwise_and.reduceat(np.where(own, rows, -1), at), 0)


def _sorted(keys: np.ndarray, rows: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Keys in order, and rows along with them; keys and places are sorted as one number where 63 bits do."""
    low = len(keys).bit_length()
    if int(keys.max(initial=0)).bit_length() + low > 63 or keys.min(initial=0) < 0:
        order = np.argsort(keys)
        return keys[order], rows[order]
    both = np.sort(keys << low | np.arange(len(keys)))
    return both >> low, rows[both & (1 << low) - 1]


def _cells(tuples: np.ndarray, fields: list[int], lead: int, others: list[int], old: int = 0) -> dict[int, tuple[np.ndarray, ...]]:
    """{mask: keys in order, tuples, bits that differ inside} of the cells over several tuples that bind ``lead`` and any of ``others``.

    With a bit ``old`` also the bits that differ among the tuples that have it, and the bits that any tuple has.
    """
    found = {}

    def enter(mask: int, field: int, rows: np.ndarray, more: list[int]) -> None:
        keys, rows = _sorted(rows & field, rows)
        at = np.flatnonzero(np.r_[True, keys[1:] != keys[:-1]]) if len(keys) else np.empty(0, np.int64)
        n = np.diff(np.r_[at, len(keys)])
        several = n > 1
        if not several.any():
            return
        rows, keys, n = rows[np.repeat(several, n)], keys[at[several]], n[several]
        at = np.cumsum(n) - n
        found[mask] = keys, n, _differ(rows, at), *((_old_differ(rows, at, old), np.bitwise_or.reduceat(rows, at)) if old else ())
        for i, d in enumerate(more):
            enter(mask | 1 << d, field | fields[d], rows, more[i + 1 :])

    if len(tuples):
        enter(1 << lead, fields[lead], tuples, others)
    return found


def choose(sums: list[np.ndarray], open_: list[np.ndarray], caps: np.ndarray, size: int) -> tuple[np.ndarray, np.ndarray]:
    """cost and kept, a row each cell and a column each cap, from the sums of children and whether a dimension may be drilled."""
    none = np.iinfo(np.int64).max
    least = np.full((size, len(caps)), none, np.int64)
    for s, o in zip(sums, open_, strict=True):
        np.minimum(least, np.where(o[:, None], s, none), out=least)
    kept = least > caps  # also where nothing can be drilled
    return np.where(kept, 1, least), kept


def _part(tuples: np.ndarray, fields: list[int], lead: int, caps: list[int], drillable: str, old: int = 0, new: int = 0) -> dict[str, np.ndarray]:
    """Counts a cap; with the bits ``old`` and ``new`` of tuples also of kept classes that only new tuples make, or that have any."""
    depth, limit = len(fields), np.array(caps, np.int64)
    small = np.min_scalar_type(max(1, *caps))
    others = [d for d in range(depth) if d > lead or (d < lead and drillable == "any")]
    cells = _cells(tuples, fields, lead, others, old)
    costs: dict[int, np.ndarray] = {}
    out = {k: np.zeros(len(caps), np.int64) for k in ("n_classes", "kept", "total_cost", "max_cost", "less", *(("added", "touched") if old else ()))}
    for mask in sorted(cells, key=lambda m: -m.bit_count()):
        keys, n, differ = cells[mask][:3]
        varies = [(differ & f) != 0 for f in fields]
        last = np.full(len(keys), -1)
        for d in range(depth):
            last[~varies[d]] = d
        field = sum(fields[d] for d in range(depth) if mask >> d & 1)
        sums, open_ = [], []
        for d in range(depth):
            may = varies[d] if drillable == "any" else varies[d] & (last < d)
            if mask >> d & 1 or not may.any():
                continue
            total = np.repeat(n[:, None], len(caps), 1)
            if (child := mask | 1 << d) in costs:
                to = np.searchsorted(keys, cells[child][0] & field)
                for c in range(len(caps)):
                    total[:, c] += np.bincount(to, costs[child][:, c].astype(np.float64) - cells[child][1], len(keys)).astype(np.int64)
            sums.append(total)
            open_.append(may)
        cost, kept = choose(sums, open_, limit, len(keys))
        costs[mask] = cost.astype(small)
        if mask & -mask == 1 << lead:
            top = np.logical_and.reduce([varies[d] for d in range(depth) if not mask >> d & 1])
            out["n_classes"] += int(top.sum())
            out["kept"] += kept[top].sum(0)
            out["total_cost"] += cost[top].sum(0)
            np.maximum(out["max_cost"], cost[top].max(0, initial=0), out=out["max_cost"])
            if old:
                before, any_ = cells[mask][3:]
                was = np.logical_and.reduce([(before & fields[d]) != 0 for d in range(depth) if not mask >> d & 1])
                out["added"] += kept[top & ~was].sum(0)
                out["touched"] += kept[top & ((any_ & new) != 0)].sum(0)
        if mask == 1 << lead:
            out["less"] += (cost - n[:, None]).sum(0)
    return out


def sweep(tuples: DataFrame, starts: list[int], caps: list[int], drillable: str = "suffix", prefixes: int = 0) -> DataFrame:
    """cap, n_classes, kept, total_cost, max_cost: ``select_sweep`` in numbers, of the tuples of ``pack``.

    With ``prefixes`` tuples have ``first``, the smallest of so many growing parts of them (from 0) that holds each; every
    part is swept, all from the same tasks, and rows have its number as ``prefix``.
    """
    spark, depth = tuples.sparkSession, len(starts) - 1
    fields = fields_of(starts)
    parts = range(max(1, prefixes))
    ns = tuples.agg(*[F.count_if(F.col("first") <= p) for p in parts]).first() if prefixes else [tuples.count()]
    caps = list(caps)

    def counts(lead: int):
        def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            read = [[c.to_numpy(zero_copy_only=False) for c in b.columns] for b in batches]
            if not read:
                return
            every, *first = (np.concatenate(c) for c in zip(*read, strict=True))
            del read
            for p in parts:
                own = every[first[0] <= p] if first else every
                if not len(own):
                    continue
                made = _part(own, fields, lead, caps, drillable)
                ends = {"bits": np.bitwise_or.reduce(own), "common": np.bitwise_and.reduce(own)}
                made |= {k: np.full(len(caps), v) for k, v in ends.items()}
                yield pa.RecordBatch.from_arrays([pa.array([p] * len(caps), pa.int32()), pa.array(caps, pa.int32()), *[pa.array(v, pa.int64()) for v in made.values()]], ["prefix", "cap", *made])

        return run

    total = {(p, cap): [n, n, n, 1] for p, n in zip(parts, ns, strict=True) for cap in caps}  # the tuples are classes, kept at cost 1
    sums: dict[tuple[int, int], list[int]] = {k: [] for k in total}
    differ: dict[int, int] = {}
    tasks = max(1, min(2000, max(ns) // TASK_TUPLES))
    for d in range(depth if max(ns) > 1 else 0):
        dealt = tuples.select("tuple", *(["first"] if prefixes else [])).repartition(tasks, F.col("tuple").bitwiseAND(F.lit(fields[d])))
        by = dealt.mapInArrow(counts(d), _SCHEMA).groupBy("prefix", "cap").agg(*[F.sum(c) for c in ("n_classes", "kept", "total_cost")], F.max("max_cost"), F.sum("less"), F.expr("bit_or(bits)"), F.expr("bit_and(common)"))
        for p, cap, n_classes, kept, cost, most, less, any_, all_ in by.collect():  # one row a part and cap
            t = total[p, cap]
            total[p, cap] = [t[0] + n_classes, t[1] + kept, t[2] + cost, max(t[3], most)]
            differ[p] = any_ ^ all_
            if differ[p] & fields[d]:
                sums[p, cap].append(ns[p] + less)
        del dealt, by
        gc.collect()
        spark._jvm.System.gc()  # Spark's cleaner then drops the files of this dimension
    for (p, cap), t in total.items():
        if ns[p] > 1 and all(differ[p] & f for f in fields):  # the cell that binds nothing is a class of its own
            least = min(sums[p, cap])
            cost = 1 if least > cap else least
            total[p, cap] = [t[0] + 1, t[1] + (least > cap), t[2] + cost, max(t[3], cost)]
    found = [(p, cap, *map(int, t)) for (p, cap), t in total.items() if ns[p]]
    made = spark.createDataFrame(found, "prefix int, cap int, n_classes bigint, kept bigint, total_cost bigint, max_cost bigint")
    return made if prefixes else made.drop("prefix")


def _all_cells(tuples: np.ndarray, fields: list[int], lead: int) -> int:
    """Cells whose first bound dimension is ``lead``, those over one tuple included."""
    later = range(lead + 1, len(fields))
    several = _cells(tuples, fields, lead, list(later))
    return len(tuples) << len(later) if not several else (len(tuples) << len(later)) - sum(int((n - 1).sum()) for _, n, *_ in several.values())


def growth(tuples: DataFrame, starts: list[int], caps: list[int], batches: int) -> list[dict[str, int]]:
    """What each of several batches adds to the classes of old tuples, drilled along any dimension: a row a batch and cap.

    ``tuples``: tuple, old (0 or 1), first (the smallest batch, from 0, that has it; each batch holds those before).
    Rows: batch, cap, n_temporary (cells of the batch alone), n_classes and kept after it, n_added (kept classes that
    are new) and touched (kept classes over a tuple of the batch).  Needs two bits above those of the dimensions.
    """
    spark, depth, fields = tuples.sparkSession, len(starts) - 1, fields_of(starts)
    old, new = 1 << starts[-1], 2 << starts[-1]
    bits = F.col("tuple") + F.col("old") * F.lit(old)
    counted = ("n_classes", "kept", "less", "added", "touched")
    schema = ", ".join(["batch int, cap int", *[f"{c} bigint" for c in (*counted, "temporary", "bits", "common", "old_bits", "old_common")]])

    def counts(lead: int):
        def run(rows: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            parts = [(b.column(0).to_numpy(zero_copy_only=False), b.column(1).to_numpy(zero_copy_only=False)) for b in rows]
            if not parts:
                return
            every, first = (np.concatenate(p) for p in zip(*parts, strict=True))
            del parts
            for batch in range(batches):
                fresh = first <= batch
                own = np.where(fresh, every | new, every)[fresh | ((every & old) != 0)]
                if not len(own):
                    continue
                made = {c: v for c, v in _part(own, fields, lead, caps, "any", old, new).items() if c in counted}
                before = own[(own & old) != 0]
                ends = {"temporary": _all_cells(every[fresh] & (old - 1), fields, lead), "bits": np.bitwise_or.reduce(own), "common": np.bitwise_and.reduce(own)}
                ends |= {"old_bits": np.bitwise_or.reduce(before), "old_common": np.bitwise_and.reduce(before)}  # 0 and -1 of none
                made |= {c: np.full(len(caps), v, np.int64) for c, v in ends.items()}
                yield pa.RecordBatch.from_arrays([pa.array([batch] * len(caps), pa.int32()), pa.array(caps, pa.int32()), *[pa.array(v, pa.int64()) for v in made.values()]], ["batch", "cap", *made])

        return run

    has = F.col("first")
    ends = tuples.agg(*[F.count_if((F.col("old") == 1) | (has <= b)) for b in range(batches)], *[F.count_if(has <= b) for b in range(batches)], *[F.count_if((F.col("old") == 0) & (has <= b)) for b in range(batches)]).first()
    whole, fresh, unseen = ends[:batches], ends[batches : 2 * batches], ends[2 * batches :]
    total = {(b, c): {"batch": b, "cap": c, "n_temporary": min(1, fresh[b]), "n_classes": whole[b], "kept": whole[b], "n_added": unseen[b], "touched": fresh[b]} for b in range(batches) for c in caps}  # the tuples and the cell that binds nothing
    sums: dict[tuple[int, int], list[int]] = {k: [] for k in total}
    varies, was = dict.fromkeys(range(batches), True), dict.fromkeys(range(batches), True)
    tasks = max(1, min(2000, max(whole, default=0) // TASK_TUPLES))
    for d in range(depth):
        dealt = tuples.select(bits.alias("tuple"), "first").repartition(tasks, F.col("tuple").bitwiseAND(F.lit(fields[d])))
        agg = [*[F.sum(c) for c in (*counted, "temporary")], *[F.expr(e) for e in ("bit_or(bits)", "bit_and(common)", "bit_or(old_bits)", "bit_and(old_common)")]]
        rows = dealt.mapInArrow(counts(d), schema).groupBy("batch", "cap").agg(*agg).collect()  # one row a batch and cap
        for b, c, n_classes, kept, less, added, touched, temporary, any_, all_, o_any, o_all in rows:
            t = total[b, c]
            for k, v in (("n_classes", n_classes), ("kept", kept), ("n_added", added), ("touched", touched), ("n_temporary", temporary)):
                t[k] += v
            if (any_ ^ all_) & fields[d]:
                sums[b, c].append(whole[b] + less)
            varies[b] &= bool((any_ ^ all_) & fields[d])
            was[b] &= bool((o_any ^ o_all) & fields[d]) and o_all != -1
        del dealt, rows
        gc.collect()
        spark._jvm.System.gc()  # Spark's cleaner then drops the files of this dimension
    for (b, c), t in total.items():
        if whole[b] > 1 and varies[b]:  # the cell that binds nothing is a class of its own
            kept = min(sums[b, c]) > c
            t["n_classes"] += 1
            t["kept"] += kept
            t["n_added"] += kept and not was[b]
            t["touched"] += kept and fresh[b] > 0
    return list(total.values())
