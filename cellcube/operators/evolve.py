"""Insertion into and deletion from a bounded store.

Only classes that cover a changed tuple can change; they are the top cells among the generalizations of the changed
tuples.  Their covers, edges, costs, kept flags, sources, feeds and values are found anew, everything else stays as it
is.  On insertion a class may split off an older one (its top cell is the meet of the old and the new top cell); on
deletion a class whose cover shrinks onto that of a finer class merges with it.  Old base tuples are not read, but for
the deleted tuples' own remaining rows.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cells import _c, _levels, enumerate_cells
from ..plans.links import feeds as build_feeds
from ..plans.links import sources as build_sources
from ..plans.select import select_cells
from ..plans.spec import CubeSpec, distinct_tuples, key_of, mask_of, merge
from ..sources.shared import cut
from ..sources.store import BoundedStore

EDGE = ("parent_id", "parent_level", "dim", "label", "child_id", "child_level", "kind")


def generalizations(tuples: DataFrame, spec: CubeSpec) -> DataFrame:
    """``tuples`` (k0..) once for every mask, with ``cell``, the id of the generalization."""
    fan = tuples.withColumn("m", F.explode(F.expr(f"sequence(0, {spec.full})")))
    return fan.withColumn("cell", key_of("m", [F.when(F.expr(f"(m & {1 << i}) <> 0"), F.col(k)) for i, k in enumerate(spec.keys)]))


def folded(spec: CubeSpec, old: str) -> list:
    """The states merged with those named ``old`` + state, which may be missing."""
    out = []
    for s in spec.states:
        f = F.least if s.startswith("min") else F.greatest if s.startswith("max") else None
        before = F.col(f"{old}{s}")
        out.append((f(s, F.coalesce(before, F.col(s))) if f else F.col(s) + F.coalesce(before, F.lit(0))).alias(s))
    return out


def _kind(child_mask: str, parent_mask: str) -> str:
    return f"CASE WHEN ({child_mask} & ~{parent_mask} & (shiftleft(1, dim) - 1)) = 0 THEN 'tree' ELSE 'link' END AS kind"


def _class_columns(spec: CubeSpec) -> list[str]:
    return ["class_id", "mask", *_c(spec, "t"), "n_tuples"]


def values_along_feeds(spec: CubeSpec, targets: DataFrame, feeds: DataFrame, known: DataFrame) -> DataFrame:
    """class_id and states of ``targets`` (class_id), from their feeders level by level; ``known``: states of all others that feed them."""
    steps = cut(feeds.join(targets.select(F.col("class_id").alias("dst_id")), "dst_id", "left_semi"), "steps")
    done, found = [known.select("class_id", *spec.states)], []
    for level in range(spec.depth - 1, -1, -1):
        have = reduce(DataFrame.unionByName, done).withColumnRenamed("class_id", "src_id")
        here = steps.filter(F.col("dst_level") == level).join(have, "src_id").groupBy(F.col("dst_id").alias("class_id")).agg(*merge(spec))
        found.append(cut(here, "values"))
        done.append(found[-1])
    return reduce(DataFrame.unionByName, found)


def _refit(store: BoundedStore, still: DataFrame, changed: DataFrame, any_edges: DataFrame) -> tuple[DataFrame, dict[str, DataFrame]]:
    """(changed classes with cost, kept, plan_dim and leaf, further relations of the new store).

    ``still``: classes of the store that stay as they are; ``changed``: the others, without a selection.
    """
    spec = store.spec
    own = cut(any_edges.join(changed.select(F.col("class_id").alias("parent_id")), "parent_id", "left_semi"), "edges")
    drills = own
    if store.drillable != "any":
        drills = own.join(changed.select(F.col("class_id").alias("parent_id"), "last_dim"), "parent_id").filter("dim > last_dim").drop("last_dim")
        drills = cut(drills, "edges")
    chosen = cut(select_cells(changed, drills, store.cap, spec.depth, known=still.select("class_id", "cost")), "selected")
    stays = still.select("class_id")
    old_edges = store.edges.join(stays.withColumnRenamed("class_id", "parent_id"), "parent_id", "left_semi")
    parts = {"any_edges": any_edges, "edges": any_edges if store.drillable == "any" else cut(old_edges.select(*EDGE).unionByName(drills.select(*EDGE)), "edges")}
    known = cut(store.sources.join(stays, "class_id", "left_semi"), "known")
    parts["sources"] = build_sources(chosen, drills, spec.depth, known)
    every = still.select("class_id", "cost", "level").unionByName(chosen.select("class_id", "cost", "level"))
    fed = build_feeds(chosen, drills, own, parts["sources"], every)
    left = store.feeds.join(stays.withColumnRenamed("class_id", "dst_id"), "dst_id", "left_semi")
    parts["feeds"] = cut(left.select("src_id", "src_level", "dst_id", "dst_level").unionByName(fed), "feeds")
    return chosen, parts


def _swapped(store: BoundedStore, still: DataFrame, chosen: DataFrame, parts: dict[str, DataFrame], tuples: DataFrame, words: DataFrame | None) -> BoundedStore:
    spec = store.spec
    bare = chosen.select(*[F.when(F.col("kept"), F.col(c)).alias(c) if c in spec.states else F.col(c) for c in store.classes.columns])
    classes = cut(still.select(*store.classes.columns).unionByName(bare), "classes")
    known = store.words if words is None else store.words.unionByName(words).distinct()
    return BoundedStore(spec, store.cap, store.drillable, parts | {"classes": classes, "tuples": tuples, "words": known})


def _located(store: BoundedStore, cells: DataFrame) -> DataFrame:
    """cell, o_id, o_mask, o0.., old_n: the old class of every cell (column cell, m its mask) that had tuples.

    A cell that is a top cell is found by its id; for the others the class with the largest cover among those that
    agree with the cell on its bound dimensions.
    """
    spec, d = store.spec, store.spec.depth
    o = ["class_id", "mask", *_c(spec, "t"), "n_tuples"]
    named = dict(zip(o, ["o_id", "o_mask", *_c(spec, "o"), "old_n"]))
    classes = store.classes.select([F.col(c).alias(named[c]) for c in o])
    direct = cut(cells.select("cell", "m").join(classes.withColumn("cell", F.col("o_id")), "cell"), "direct")
    rest = cut(cells.select("cell", "m").join(direct.select("cell"), "cell", "left_anti"), "rest")
    masks = sorted(r[0] for r in rest.select("m").distinct().collect())  # at most 2^depth numbers
    wanted = F.array(*map(F.lit, masks)) if masks else F.array().cast("array<int>")
    fit = classes.withColumn("m", F.explode(F.filter(wanted, lambda m: F.col("o_mask").bitwiseAND(m) == m)))
    fit = fit.withColumn("cell", key_of("m", [F.when(F.expr(f"(m & {1 << i}) <> 0"), F.col(f"o{i}")) for i in range(d)]))
    inner = [F.col(named[c]) for c in o]
    best = fit.join(rest.select("cell"), "cell", "left_semi").groupBy("cell").agg(F.max_by(F.struct(*inner), "old_n").alias("o")).select("cell", "o.*")
    return direct.select("cell", *named.values()).unionByName(best.select("cell", *named.values()))


def insert(store: BoundedStore, rows: DataFrame, words: DataFrame | None = None) -> BoundedStore:
    """The store after new base rows (``words``: dictionary of their values, where values may be new)."""
    spec = store.spec
    fresh = cut(distinct_tuples(rows, spec), "fresh")
    leaves = store.classes.filter(F.col("mask") == spec.full).select(F.col("class_id").alias("cell"), F.lit(0).alias("_old"))
    added = fresh.withColumn("cell", key_of(F.lit(spec.full), spec.keys)).join(leaves, "cell", "left").select(*spec.keys, F.coalesce("_old", F.lit(1)).alias("added"))
    grown = generalizations(added, spec).groupBy("cell").agg(F.sum("added").alias("added"))
    cells = enumerate_cells(fresh, spec).withColumn("cell", key_of("mask", _c(spec, "c"))).withColumnRenamed("mask", "m")
    cells = cut(cells.select("cell", "m", *_c(spec, "c"), *_c(spec, "t"), *spec.states).join(grown, "cell"), "new_cells")
    # the old value of a class is read from the kept classes it is rebuilt from
    old = cut(_located(store, cells), "located")
    wanted = old.select(F.col("o_id").alias("class_id")).distinct()
    kept = store.classes.filter("kept").select(F.col("class_id").alias("source_id"), *spec.states)
    values = store.sources.join(wanted, "class_id", "left_semi").join(kept, "source_id").groupBy(F.col("class_id").alias("o_id")).agg(*[m.alias(f"old_{s}") for m, s in zip(merge(spec), spec.states)])
    both = cells.join(old.join(values, "o_id"), "cell", "left")
    tops = [F.when(F.col("o_id").isNull() | (F.col(f"t{i}") == F.col(f"o{i}")), F.col(f"t{i}")).alias(f"n{i}") for i in range(spec.depth)]
    both = both.select("cell", "m", *_c(spec, "c"), "o_id", "o_mask", *_c(spec, "o"), (F.coalesce("old_n", F.lit(0)) + F.col("added")).alias("n_tuples"), *folded(spec, "old_"), *tops)
    both = both.withColumn("mask", mask_of(_c(spec, "n"))).withColumn("class_id", key_of("mask", _c(spec, "n")))
    both = cut(both.select(*[F.col(f"n{i}").alias(f"t{i}") for i in range(spec.depth)], *[c for c in both.columns if c not in _c(spec, "n")]), "meets")
    # the cell that is the top cell itself speaks for its class
    tops = both.filter("cell = class_id")
    changed = cut(_levels(tops.select(*_class_columns(spec), *spec.states), spec), "changed")
    still = cut(store.classes.join(changed.select("class_id"), "class_id", "left_anti"), "still")

    every = F.filter(F.array(*[F.when(F.col(f"c{i}").isNotNull(), F.lit(i)) for i in range(spec.depth)]), lambda x: x.isNotNull())
    down = both.filter("m <> 0").withColumn("dim", F.explode(every))
    less = [F.when(F.col("dim") != i, F.col(f"c{i}")) for i in range(spec.depth)]
    down = down.select(key_of(F.expr("m - shiftleft(1, dim)"), less).alias("parent_id"), "dim", F.element_at(F.array(*_c(spec, "c")), F.col("dim") + 1).alias("label"), F.col("class_id").alias("child_id"), F.col("mask").alias("child_mask"))
    parents = changed.select(F.col("class_id").alias("parent_id"), F.col("mask").alias("parent_mask"), F.col("level").alias("parent_level"))
    shaped = ["parent_id", "parent_level", "dim", "label", "child_id", "bit_count(child_mask) AS child_level", _kind("child_mask", "parent_mask")]
    touched = cut(down.join(parents, "parent_id").selectExpr(*shaped), "edges")
    # steps of the old class that no new tuple takes, and the step back to it on dimensions that only it binds
    was = tops.filter("o_id IS NOT NULL").select(F.col("class_id").alias("new_id"), "o_id", "o_mask", "mask", *_c(spec, "o"))
    masks = store.classes.select(F.col("class_id").alias("child_id"), F.col("mask").alias("child_mask"))
    old_steps = store.any_edges.select(F.col("parent_id").alias("o_id"), "dim", "label", "child_id").join(was.select("o_id", "new_id"), "o_id").join(masks, "child_id")
    back = was.withColumn("dim", F.explode(F.expr(f"filter(sequence(0, {spec.depth - 1}), i -> (o_mask & ~mask & shiftleft(1, i)) <> 0)")))
    back = back.select("new_id", "dim", F.element_at(F.array(*_c(spec, "o")), F.col("dim") + 1).alias("label"), F.col("o_id").alias("child_id"), F.col("o_mask").alias("child_mask"))
    quiet = old_steps.select(F.col("new_id").alias("parent_id"), "dim", "label", "child_id", "child_mask").unionByName(back.withColumnRenamed("new_id", "parent_id"))
    quiet = quiet.join(touched.select("parent_id", "dim", "label"), ["parent_id", "dim", "label"], "left_anti").join(parents, "parent_id").selectExpr(*shaped)
    before = store.any_edges.join(changed.select(F.col("class_id").alias("parent_id")), "parent_id", "left_anti")
    any_edges = cut(before.select(*EDGE).unionByName(touched).unionByName(quiet), "edges")
    chosen, parts = _refit(store, still, changed, any_edges)
    tuples = cut(store.tuples.unionByName(fresh.select(store.tuples.columns)).groupBy(*spec.keys).agg(*merge(spec)), "tuples")
    return _swapped(store, still, chosen, parts, tuples, words)


def delete(store: BoundedStore, gone: DataFrame, remaining: DataFrame) -> BoundedStore:
    """The store after base rows ``gone`` were deleted; of ``remaining``, the base rows left, only those of touched tuples are used."""
    spec, d = store.spec, store.spec.depth
    hit = cut(distinct_tuples(gone, spec).select(*spec.keys), "hit")
    rest = cut(distinct_tuples(remaining, spec).join(hit, spec.keys, "left_semi"), "rest")
    lost = hit.join(rest.select(*spec.keys, F.lit(0).alias("_left")), spec.keys, "left").withColumn("lost", F.coalesce("_left", F.lit(1)))
    above = generalizations(lost, spec).groupBy(F.col("cell").alias("class_id")).agg(F.sum("lost").alias("lost"))
    touched = cut(store.classes.select(*_class_columns(spec), "last_dim", "level").join(above, "class_id").withColumn("n_tuples", F.col("n_tuples") - F.col("lost")).drop("lost"), "touched")
    still = cut(store.classes.join(touched.select("class_id"), "class_id", "left_anti"), "still")
    # steps of the touched classes that still lead somewhere; a dimension with one of them left is constant
    empty = touched.filter("n_tuples = 0").select(F.col("class_id").alias("child_id"))
    steps = store.any_edges.join(touched.filter("n_tuples > 0").select(F.col("class_id").alias("parent_id")), "parent_id", "left_semi")
    steps = cut(steps.join(empty, "child_id", "left_anti").select("parent_id", "dim", "label", "child_id"), "steps")
    bound = steps.groupBy("parent_id", "dim").agg(F.count("*").alias("n"), F.min("label").alias("label")).filter("n = 1")
    bound = bound.groupBy(F.col("parent_id").alias("class_id")).agg(*[F.max(F.when(F.col("dim") == i, F.col("label"))).alias(f"b{i}") for i in range(d)])
    moved = touched.join(bound, "class_id").select(F.col("class_id").alias("was"), *[F.coalesce(f"t{i}", f"b{i}").alias(f"t{i}") for i in range(d)])
    moved = cut(moved.withColumn("now_mask", mask_of(_c(spec, "t"))).select("was", key_of("now_mask", _c(spec, "t")).alias("now"), "now_mask"), "moved")
    changed = cut(touched.filter("n_tuples > 0").join(moved.select(F.col("was").alias("class_id")), "class_id", "left_anti"), "changed")
    masks = store.classes.select(F.col("class_id").alias("child_id"), F.col("mask").alias("old_mask"))
    parents = changed.select(F.col("class_id").alias("parent_id"), F.col("mask").alias("parent_mask"), F.col("level").alias("parent_level"))
    lead = steps.join(parents, "parent_id").join(masks, "child_id").join(moved.withColumnRenamed("was", "child_id"), "child_id", "left")
    lead = lead.withColumn("child_mask", F.coalesce("now_mask", "old_mask")).withColumn("child_id", F.coalesce("now", "child_id"))
    lead = lead.selectExpr("parent_id", "parent_level", "dim", "label", "child_id", "bit_count(child_mask) AS child_level", _kind("child_mask", "parent_mask"))
    before = store.any_edges.join(touched.select(F.col("class_id").alias("parent_id")), "parent_id", "left_anti")
    any_edges = cut(before.select(*EDGE).unionByName(lead), "edges")
    chosen, parts = _refit(store, still, changed, any_edges)
    single = rest.select(key_of(F.lit(spec.full), spec.keys).alias("class_id"), *spec.states)
    targets = chosen.filter(F.col("kept") & (F.col("mask") != spec.full)).select("class_id")
    known = still.filter("kept").select("class_id", *spec.states).unionByName(single)
    values = values_along_feeds(spec, targets, parts["feeds"], known).unionByName(single)
    chosen = chosen.drop(*spec.states).join(values, "class_id", "left")
    tuples = cut(store.tuples.join(hit, spec.keys, "left_anti").unionByName(rest.select(store.tuples.columns)), "tuples")
    return _swapped(store, still, chosen, parts, tuples, None)


def refresh(store: BoundedStore, touched: DataFrame) -> DataFrame:
    """The classes after measure changes: new states of existing tuples (k0.., states) enter their leaves and go up along feeds.

    Minima and maxima come out right whichever way values moved; only kept classes above a touched tuple are read anew.
    """
    spec = store.spec
    single = cut(touched.select(key_of(F.lit(spec.full), spec.keys).alias("class_id"), *spec.states), "single")
    above = generalizations(touched.select(*spec.keys), spec).select(F.col("cell").alias("class_id")).distinct()
    hit = cut(store.classes.filter("kept").select("class_id", "mask").join(above, "class_id", "left_semi"), "hit")
    known = store.classes.filter("kept").select("class_id", *spec.states).join(hit, "class_id", "left_anti").unionByName(single)
    values = values_along_feeds(spec, hit.filter(F.col("mask") != spec.full), store.feeds, known).unionByName(single)
    new = values.select("class_id", *[F.col(s).alias(f"_n_{s}") for s in spec.states])
    out = store.classes.join(new, "class_id", "left")
    return out.select(*[F.coalesce(f"_n_{c}", c).alias(c) if c in spec.states else F.col(c) for c in store.classes.columns])
