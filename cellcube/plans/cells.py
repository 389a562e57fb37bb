"""Cells of the cube, cover classes, drill edges and the prefix tree.

Every cell carries the codes it binds (c0.., NULL is ALL), its top cell
(t0..: the codes that are constant over its cover set) and its states.
Cells with one top cell have one cover set and form a class.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import cut
from .spec import CubeSpec, key_of, mask_of, merge


def _c(spec: CubeSpec, p: str) -> list[str]:
    return [f"{p}{i}" for i in range(spec.depth)]


def _finish(df: DataFrame, spec: CubeSpec) -> DataFrame:
    """From c0.., lo0.., hi0..: masks, top cells and ids."""
    df = df.select(*_c(spec, "c"), *[F.when(F.col(f"lo{i}") == F.col(f"hi{i}"), F.col(f"lo{i}")).alias(f"t{i}") for i in range(spec.depth)], "n_tuples", *spec.states)
    df = df.withColumn("mask", mask_of(_c(spec, "c"))).withColumn("tmask", mask_of(_c(spec, "t")))
    return df.withColumn("class_id", key_of("tmask", _c(spec, "t")))


def enumerate_cells(tuples: DataFrame, spec: CubeSpec, how: str = "cube") -> DataFrame:
    """Every non-empty cell; ``how``: "cube" (one Expand, partial aggregation) or "by_level" (each cuboid from its smallest finer one)."""
    ranges = [f(f"e{i}").alias(f"{n}{i}") for i in range(spec.depth) for n, f in (("lo", F.min), ("hi", F.max))]
    if how == "cube":
        wide = tuples.select("*", *[F.col(k).alias(f"e{i}") for i, k in enumerate(spec.keys)])
        cube = wide.cube(*spec.keys).agg(F.count("*").alias("n_tuples"), *merge(spec), *ranges)
        return _finish(cube.select(*[F.col(k).alias(f"c{i}") for i, k in enumerate(spec.keys)], "n_tuples", *spec.states, *[c for i in range(spec.depth) for c in (f"lo{i}", f"hi{i}")]), spec)
    if how != "by_level":
        raise ValueError(how)
    masks = sorted(range(spec.full + 1), key=lambda m: -m.bit_count())
    sized = tuples.agg(*[F.approx_count_distinct(F.xxhash64(F.lit(m), *[k for i, k in enumerate(spec.keys) if m >> i & 1])).alias(f"n{m}") for m in masks]).first()
    finest = cut(tuples.select(*[F.col(k).alias(f"c{i}") for i, k in enumerate(spec.keys)], F.lit(1).cast("bigint").alias("n_tuples"), *spec.states, *[F.col(k).alias(f"{n}{i}") for i, k in enumerate(spec.keys) for n in ("lo", "hi")]), "cuboid")
    done = {spec.full: finest}
    wider = [f(f"{n}{i}").alias(f"{n}{i}") for i in range(spec.depth) for n, f in (("lo", F.min), ("hi", F.max))]
    for m in masks[1:]:
        source = min((x for x in done if x & m == m and (x ^ m).bit_count() == 1), key=lambda x: sized[f"n{x}"])
        bound = [f"c{i}" for i in range(spec.depth) if m >> i & 1]
        made = done[source].groupBy(*bound).agg(F.sum("n_tuples").alias("n_tuples"), *merge(spec), *wider)
        if not bound:
            made = made.filter("n_tuples IS NOT NULL")  # an empty base has no cell
        for i in range(spec.depth):
            if not m >> i & 1:
                made = made.withColumn(f"c{i}", F.lit(None).cast("bigint"))
        done[m] = cut(made.select(finest.columns), "cuboid") if m.bit_count() > 1 else made.select(finest.columns)
    return _finish(reduce(DataFrame.unionByName, done.values()), spec)


def classes_of(cells: DataFrame, spec: CubeSpec) -> DataFrame:
    """One row per class: class_id, mask, level, last_dim, t0.., n_tuples, states (equal for all its cells)."""
    states = [F.max(s).alias(s) for s in ["n_tuples", *spec.states]]
    out = cells.groupBy("class_id", F.col("tmask").alias("mask"), *_c(spec, "t")).agg(*states)
    return _levels(out, spec)


def _levels(df: DataFrame, spec: CubeSpec) -> DataFrame:
    last = reduce(lambda a, i: F.when(F.col(f"t{i}").isNotNull(), F.lit(i)).otherwise(a), range(spec.depth), F.lit(-1))
    return df.withColumn("level", F.bit_count("mask").cast("int")).withColumn("last_dim", last)


def cover_classes(tuples: DataFrame, spec: CubeSpec, how: str = "cube") -> DataFrame:
    """Classes of a base; ``how``: "cube", "by_level" or "descend" (only covers that still hold several tuples are expanded)."""
    if how != "descend":
        return classes_of(enumerate_cells(tuples, spec, how), spec)
    return classes_of(descend(tuples, spec), spec)


def descend(tuples: DataFrame, spec: CubeSpec) -> DataFrame:
    """Temporary classes from ALL downward, one round per drilled dimension.

    A node drills the dimensions after its last one, up to the first that its top cell binds.  A temporary class
    that binds an earlier dimension left open by the path is a link and stops; so does a cover of one tuple.
    """
    ends = [f(k).alias(f"{n}{i}") for i, k in enumerate(spec.keys) for n, f in (("lo", F.min), ("hi", F.max))]
    root = tuples.agg(F.count("*").alias("n_tuples"), *merge(spec), *ends).filter("n_tuples > 0")
    found = [root]
    top = root.select(*[F.when(F.col(f"lo{i}") == F.col(f"hi{i}"), F.col(f"lo{i}")).alias(f"w{i}") for i in range(spec.depth)], "n_tuples").filter("n_tuples > 1").select(mask_of(_c(spec, "w")).alias("wmask"), F.lit(0).alias("pmask"), F.lit(-1).alias("last"), F.lit(0).cast("bigint").alias("node"))
    members = tuples.join(F.broadcast(top), F.lit(True))
    for _ in range(spec.depth):
        # dimensions after the last, up to and including the first that the top cell binds
        later = F.expr(f"filter(sequence(0, {spec.depth - 1}), d -> d > last AND (wmask & (shiftleft(1, d) - 1) & ~(shiftleft(2, last) - 1)) = 0)" if spec.depth else "array()")
        fan = cut(members.withColumn("dim", F.explode(later)).withColumn("code", F.element_at(F.array(*spec.keys), F.col("dim") + 1)), "fan")
        temp = fan.groupBy("node", "dim", "code", "pmask").agg(F.count("*").alias("n_tuples"), *merge(spec), *ends)
        temp = cut(temp.withColumn("wmask", reduce(lambda a, b: a + b, [F.when(F.col(f"lo{i}") == F.col(f"hi{i}"), F.lit(1 << i)).otherwise(0) for i in range(spec.depth)])), "temporary")
        found.append(temp.select(root.columns))
        tree = temp.filter("n_tuples > 1 AND (wmask & ~pmask & (shiftleft(1, dim) - 1)) = 0").select("node", "dim", "code", F.col("wmask").alias("_w"))
        members = fan.join(tree, ["node", "dim", "code"]).select(*spec.keys, *spec.states, F.col("_w").alias("wmask"), F.expr("pmask | shiftleft(1, dim)").alias("pmask"), F.col("dim").alias("last"), F.xxhash64("node", "dim", "code").alias("node"))
    single = tuples.select(F.lit(1).cast("bigint").alias("n_tuples"), *spec.states, *[F.col(k).alias(f"{n}{i}") for i, k in enumerate(spec.keys) for n in ("lo", "hi")])
    every = reduce(DataFrame.unionByName, [*found, single])
    return _finish(every.select("*", *[F.lit(None).cast("bigint").alias(f"c{i}") for i in range(spec.depth)]), spec)


def drill_edges(classes: DataFrame, cells: DataFrame, spec: CubeSpec, drillable: str = "suffix") -> DataFrame:
    """parent_id, parent_level, dim, label, child_id, child_level, kind ("tree" or "link").

    "suffix": a class drills the dimensions after its last bound one.  "any": every unbound dimension.
    Each cell, with one bound dimension taken back, names the parent cell; only parents that are top cells are classes.
    """
    last = reduce(lambda a, i: F.when(F.col(f"c{i}").isNotNull(), F.array(F.lit(i))).otherwise(a), range(spec.depth), F.array().cast("array<int>"))
    every = F.filter(F.array(*[F.when(F.col(f"c{i}").isNotNull(), F.lit(i)) for i in range(spec.depth)]), lambda x: x.isNotNull())
    down = cells.filter("mask <> 0").withColumn("dim", F.explode(last if drillable == "suffix" else every))
    less = [F.when(F.col("dim") != i, F.col(f"c{i}")) for i in range(spec.depth)]
    down = down.select(key_of(F.expr("mask - shiftleft(1, dim)"), less).alias("parent_id"), "dim", F.element_at(F.array(*_c(spec, "c")), F.col("dim") + 1).alias("label"), F.col("class_id").alias("child_id"), F.col("tmask").alias("child_mask"))
    parents = classes.select(F.col("class_id").alias("parent_id"), F.col("mask").alias("parent_mask"), F.col("level").alias("parent_level"))
    tree = F.expr("(child_mask & ~parent_mask & (shiftleft(1, dim) - 1)) = 0")
    return down.join(parents, "parent_id").select("parent_id", "parent_level", "dim", "label", "child_id", F.bit_count("child_mask").cast("int").alias("child_level"), F.when(tree, "tree").otherwise("link").alias("kind"))


def prefix_tree(classes: DataFrame, spec: CubeSpec) -> DataFrame:
    """path_id, parent_path_id, depth, dim, label, p0.., class_id: the nodes met on the dimension-ordered paths to all classes.

    A class is reached along its bound dimensions in order; every prefix of such a path is a node, and a prefix that
    is itself a top cell is that class's node (class_id is NULL otherwise).
    """
    cut_at = F.explode(F.expr(f"filter(sequence(-1, {spec.depth - 1}), d -> d = -1 OR (mask & shiftleft(1, d)) <> 0)"))
    nodes = classes.withColumn("dim", cut_at)
    p = [F.when(F.col("dim") >= i, F.col(f"t{i}")) for i in range(spec.depth)]
    before = [F.when(F.col("dim") > i, F.col(f"t{i}")) for i in range(spec.depth)]
    nodes = nodes.select("dim", *[c.alias(f"p{i}") for i, c in enumerate(p)], *[c.alias(f"b{i}") for i, c in enumerate(before)]).distinct()
    nodes = nodes.withColumn("path_id", key_of(mask_of(_c(spec, "p")), _c(spec, "p"))).withColumn("parent_path_id", F.when(F.col("dim") >= 0, key_of(mask_of(_c(spec, "b")), _c(spec, "b"))))
    label = reduce(lambda a, i: F.when(F.col("dim") == i, F.col(f"p{i}")).otherwise(a), range(spec.depth), F.lit(None).cast("bigint"))
    out = nodes.select("path_id", "parent_path_id", F.bit_count(mask_of(_c(spec, "p"))).cast("int").alias("depth"), "dim", label.alias("label"), *_c(spec, "p"))
    return out.join(classes.select(F.col("class_id").alias("path_id"), "class_id"), "path_id", "left")
