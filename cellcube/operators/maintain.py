"""Keeping a store current: signed deltas, batches along feeds, new and vanishing tuples.

Additive states (sum, cnt) take deltas; minima and maxima fold on insertion.
Changes that may move an extreme inwards (deletions, changed measures) read
the feeders again, see ``evolve.refresh``.  New and vanishing tuples of a
bounded store are ``evolve.insert`` and ``evolve.delete``.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..plans.cells import _c, _levels, enumerate_cells
from ..plans.spec import CubeSpec, distinct_tuples, encode, key_of, mask_of, merge
from ..sources.shared import cut
from ..sources.store import BoundedStore


def additive(spec: CubeSpec) -> list[str]:
    return ["cnt"] + [f"sum_{m.name}" for m in spec.measures]


def signed_deltas(spec: CubeSpec, inserted: DataFrame | None = None, deleted: DataFrame | None = None) -> DataFrame:
    """k0.. and states per distinct tuple; an update is a deletion and an insertion of the same tuple.

    Additive states are differences; minima and maxima are those of the inserted rows (NULL where there are none).
    """
    parts = []
    for df, sign in ((inserted, 1), (deleted, -1)):
        if df is not None:
            adds = additive(spec)
            parts.append(distinct_tuples(df, spec).select(*spec.keys, *[(F.col(c) * sign if c in adds else F.col(c) if sign > 0 else F.lit(None).cast("bigint")).alias(c) for c in spec.states]))
    both = reduce(DataFrame.unionByName, parts)
    return both.groupBy(*spec.keys).agg(*merge(spec))


def _at_leaves(store: BoundedStore, deltas: DataFrame) -> DataFrame:
    """Deltas at the classes of single tuples (every tuple has its own)."""
    spec = store.spec
    return deltas.select(key_of(F.lit(spec.full), spec.keys).alias("id"), *spec.states)


def propagate(store: BoundedStore, deltas: DataFrame, carry: tuple[str, ...] = ()) -> tuple[DataFrame, DataFrame]:
    """(applied, calls): the delta of every affected kept class, and the messages passed along feeds.

    Levels run from the finest up: all feeders of a class are finer, so each class gathers everything that arrives,
    is applied once and passes on once.  ``carry`` keeps change ids apart (tuple-wise maintenance).
    """
    spec, states = store.spec, store.spec.states
    level = store.classes.select(F.col("class_id").alias("id"), "level")
    pending = [cut(deltas.join(level, "id").select("id", "level", *carry, *states), "pending")]
    applied, calls = [], []
    for ell in range(spec.depth, -1, -1):
        arrived = reduce(DataFrame.unionByName, pending).filter(F.col("level") == ell)
        now = cut(arrived.groupBy("id", *carry).agg(*merge(spec)), "applied")
        applied.append(now)
        feeds = store.feeds.filter(F.col("src_level") == ell).select(F.col("src_id").alias("id"), "dst_id", F.col("dst_level").alias("level"))
        sent = cut(now.join(feeds, "id").select(F.col("dst_id").alias("id"), "level", *carry, *states), "sent")
        pending.append(sent)
        calls.append(sent)
    return reduce(DataFrame.unionByName, applied), reduce(DataFrame.unionByName, calls)


def routed(store: BoundedStore, deltas: DataFrame) -> DataFrame:
    """The delta of every affected kept class without feeds: each changed tuple goes to the kept masks in use."""
    spec = store.spec
    kept = store.classes.filter("kept").select("class_id", "mask")
    masks = sorted(r[0] for r in kept.select("mask").distinct().collect())  # at most 2^depth numbers
    fan = deltas.withColumn("mask", F.explode(F.array(*map(F.lit, masks)))) if masks else deltas.withColumn("mask", F.lit(0)).limit(0)
    cell = key_of("mask", [F.when(F.expr(f"(mask & {1 << i}) <> 0"), F.col(k)) for i, k in enumerate(spec.keys)])
    return fan.withColumn("id", cell).join(kept.select(F.col("class_id").alias("id")), "id", "left_semi").groupBy("id").agg(*merge(spec))


def apply_deltas(store: BoundedStore, applied: DataFrame) -> DataFrame:
    """The classes of the store with the states moved by ``applied`` (id, deltas): sums add, extremes widen."""
    spec, adds = store.spec, additive(store.spec)
    moved = applied.select(F.col("id").alias("class_id"), *[F.col(c).alias(f"_d_{c}") for c in spec.states])
    out = store.classes.join(moved, "class_id", "left")

    def after(c: str) -> Column:
        if c not in spec.states:
            return F.col(c)
        if c in adds:
            return (F.col(c) + F.coalesce(f"_d_{c}", F.lit(0))).alias(c)
        wider = (F.least if c.startswith("min") else F.greatest)(c, f"_d_{c}")  # NULL counts as nothing
        return F.when(F.col("kept"), wider).alias(c)

    return out.select(*map(after, store.classes.columns))


def batch_update(store: BoundedStore, deltas: DataFrame, how: str = "feeds") -> DataFrame:
    """New classes after changes to existing tuples; ``how``: "feeds" or "route".

    Exact for all states where rows are only inserted; where rows are deleted, minima and maxima need ``evolve.refresh``.
    """
    applied = propagate(store, _at_leaves(store, deltas))[0] if how == "feeds" else routed(store, deltas)
    return apply_deltas(store, applied)


def update_tuplewise(store: BoundedStore, rows: DataFrame, sign: int = 1) -> tuple[DataFrame, DataFrame]:
    """(new classes, calls): every changed base row travels on its own, as when rows are applied one by one.

    With ``sign=-1`` rows leave: additive states only, see ``batch_update``.
    """
    spec = store.spec
    coded = encode(rows, spec).withColumn("change_id", F.monotonically_increasing_id())
    own = []
    for m in spec.measures:
        value = F.col(f"m_{m.name}")
        own.append((value * sign).alias(f"sum_{m.name}"))
        own += [(value if sign > 0 else F.lit(None).cast("bigint")).alias(f"{a}_{m.name}") for a in ("min", "max")]
    one = coded.select(key_of(F.lit(spec.full), spec.keys).alias("id"), "change_id", F.lit(sign).cast("bigint").alias("cnt"), *own)
    applied, calls = propagate(store, cut(one, "changes"), ("change_id",))
    return apply_deltas(store, applied.groupBy("id").agg(*merge(spec))), calls


def pending_calls(store: BoundedStore, deltas: DataFrame) -> DataFrame:
    """id, calls: how many messages each kept class waits for before it applies its change; no values are read."""
    spec, ell = store.spec, store.classes.select(F.col("class_id").alias("id"), "level")
    touched = cut(_at_leaves(store, deltas).select("id").join(ell, "id"), "touched")
    waits = []
    seen = [touched]
    for level in range(spec.depth, -1, -1):
        now = reduce(DataFrame.unionByName, seen).filter(F.col("level") == level).select("id").distinct()
        out = cut(store.feeds.join(now.withColumnRenamed("id", "src_id"), "src_id", "left_semi").select(F.col("dst_id").alias("id"), F.col("dst_level").alias("level")), "waits")
        waits.append(out)
        seen.append(out)
    return reduce(DataFrame.unionByName, waits).groupBy("id").agg(F.count("*").alias("calls"))


def _meet(spec: CubeSpec, a: str, b: str) -> list[Column]:
    return [F.when(F.col(f"{a}{i}") == F.col(f"{b}{i}"), F.col(f"{a}{i}")).alias(f"t{i}") for i in range(spec.depth)]


def insert_classes(classes: DataFrame, spec: CubeSpec, new: DataFrame, temporary: DataFrame | None = None) -> DataFrame:
    """All classes (every value kept) after new rows: old ones that gain nothing, and the recomputed rest.

    For a class store only (a bounded one: ``evolve.insert``).  ``temporary``: the cells over the new rows, if known.

    Each cell over the new tuples finds its old class by containment; the new top cell is the meet of both top cells
    and the states merge.  Old tuples are never read.  ``n_tuples`` counts distinct tuples, so tuples that exist
    already add rows but no tuple.
    """
    d, states = spec.depth, spec.states
    if "kept" in classes.columns and classes.filter("NOT kept").limit(1).count():
        raise ValueError("classes without a value: a bounded store takes new rows by evolve.insert")
    fresh = cut(distinct_tuples(new, spec), "fresh")
    single = classes.filter(F.col("n_tuples") == 1).select(F.col("class_id").alias("_leaf"))
    known = fresh.withColumn("_leaf", key_of(F.lit(spec.full), spec.keys)).join(single.withColumn("_old", F.lit(1)), "_leaf", "left").withColumn("added", F.when(F.col("_old").isNull(), 1).otherwise(0))
    cells = cut(enumerate_cells(fresh, spec), "new_cells") if temporary is None else temporary
    grown = known.withColumn("m", F.explode(F.expr(f"sequence(0, {spec.full})"))).withColumn("cell", key_of("m", [F.when(F.expr(f"(m & {1 << i}) <> 0"), F.col(k)) for i, k in enumerate(spec.keys)])).groupBy("cell").agg(F.sum("added").alias("added"))
    cells = cells.withColumn("cell", key_of("mask", _c(spec, "c"))).join(grown, "cell")
    fit = classes.withColumn("m", F.explode(F.expr(f"filter(sequence(0, {spec.full}), m -> (mask & m) = m)")))
    fit = fit.withColumn("cell", key_of("m", [F.when(F.expr(f"(m & {1 << i}) <> 0"), F.col(f"t{i}")) for i in range(d)]))
    old = fit.join(cells.select("cell"), "cell", "left_semi").groupBy("cell").agg(F.max_by(F.struct(*[F.col(f"t{i}").alias(f"o{i}") for i in range(d)], F.col("n_tuples").alias("old_n"), *[F.col(s).alias(f"old_{s}") for s in states]), "n_tuples").alias("o"))
    both = cells.join(old, "cell", "left").select("cell", "added", F.col("o").isNull().alias("alone"), *_c(spec, "t"), "n_tuples", *states, "o.*")
    folded = []
    for s in states:
        f = F.least if s.startswith("min") else F.greatest if s.startswith("max") else None
        folded.append((f(s, F.coalesce(f"old_{s}", F.col(s))) if f else F.col(s) + F.coalesce(f"old_{s}", F.lit(0))).alias(s))
    tops = [F.when(F.col("alone") | (F.col(f"t{i}") == F.col(f"o{i}")), F.col(f"t{i}")).alias(f"t{i}") for i in range(d)]
    changed = both.select(*tops, (F.coalesce("old_n", F.lit(0)) + F.col("added")).alias("n_tuples"), *folded).distinct()
    changed = changed.withColumn("mask", mask_of(_c(spec, "t"))).withColumn("class_id", key_of("mask", _c(spec, "t"))).dropDuplicates(["class_id"])
    still = classes.select("class_id", "mask", *_c(spec, "t"), "n_tuples", *states).join(changed.select("class_id"), "class_id", "left_anti")
    return _levels(still.unionByName(changed.select(still.columns)), spec)


def extremes_to_recompute(store: BoundedStore, gone: DataFrame) -> DataFrame:
    """class_id of kept classes whose minimum or maximum equals a deleted value: their feeders must be read again."""
    spec = store.spec
    fan = encode(gone, spec).withColumn("m", F.explode(F.expr(f"sequence(0, {spec.full})")))
    cell = key_of("m", [F.when(F.expr(f"(m & {1 << i}) <> 0"), F.col(k)) for i, k in enumerate(spec.keys)])
    ends = fan.withColumn("class_id", cell).groupBy("class_id").agg(*[f(f"m_{m.name}").alias(f"_{n}_{m.name}") for m in spec.measures for n, f in (("min", F.min), ("max", F.max))])
    hit = reduce(lambda a, b: a | b, [F.col(f"_{n}_{m.name}") == F.col(f"{n}_{m.name}") for m in spec.measures for n in ("min", "max")])
    return store.classes.filter("kept").join(ends, "class_id").filter(hit).select("class_id")
