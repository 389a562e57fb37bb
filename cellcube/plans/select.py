"""Costs and the bounded selection, level by level from the finest classes up.

A class's children all bind more dimensions, so when a level is decided every
finer level already is.  Each round sums the children's costs per (class,
dimension), takes the cheapest dimension (lowest ordinal on ties) and keeps
the class when that exceeds the cap.  Rounds are known beforehand (depth + 1)
and each is written out, so plans stay small and nothing is computed twice.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import cut
from .cells import _c
from .spec import CubeSpec, key_of, mask_of, merge


def select_sweep(nodes: DataFrame, edges: DataFrame, caps: list[int | None], depth: int, node: str = "class_id", known: DataFrame | None = None) -> DataFrame:
    """``nodes`` (id, level) with cap, cost, kept, plan_dim, leaf for every cap of ``caps``; None never keeps a class that can drill.

    ``known`` (id, cost): nodes decided before, for a selection of some nodes only.  Edges that carry the level of
    their parent are read at that level alone.
    """
    spark = nodes.sparkSession
    leveled = "parent_level" in edges.columns
    wanted = F.broadcast(spark.createDataFrame([(c if c is not None else -1,) for c in caps], "cap int"))
    narrow = nodes.select(F.col(node).alias("id"), "level")
    edges = edges.select("parent_id", "dim", "child_id", *(["parent_level"] if leveled else []))
    decided: list[DataFrame] = []
    before = [] if known is None else [known.join(wanted, F.lit(True)).select(F.col(node).alias("id"), "cap", "cost")]
    for level in range(depth, -1, -1):
        here = narrow.filter(F.col("level") == level).join(wanted, F.lit(True))
        if decided or before:
            finer = reduce(DataFrame.unionByName, [d.select("id", "cap", "cost") for d in [*before, *decided]]).withColumnRenamed("id", "child_id")
            parents = narrow.filter(F.col("level") == level).select(F.col("id").alias("parent_id"))
            mine = edges.filter(F.col("parent_level") == level) if leveled else edges.join(parents, "parent_id", "left_semi")
            sums = mine.join(finer, "child_id").groupBy(F.col("parent_id").alias("id"), "cap", "dim").agg(F.sum("cost").alias("c"))
            best = sums.groupBy("id", "cap").agg(F.min(F.struct("c", "dim")).alias("b"))
            here = here.join(best, ["id", "cap"], "left").select("id", "level", "cap", F.col("b.c").alias("c"), F.col("b.dim").alias("plan_dim"))
        else:
            here = here.select("id", "level", "cap", F.lit(None).cast("bigint").alias("c"), F.lit(None).cast("int").alias("plan_dim"))
        over = F.col("c").isNull() | ((F.col("cap") >= 0) & (F.col("c") > F.col("cap")))
        here = here.select("id", "level", "cap", F.when(over, F.lit(1).cast("bigint")).otherwise(F.col("c")).alias("cost"), over.alias("kept"), "plan_dim", F.col("c").isNull().alias("leaf"))
        decided.append(cut(here, "level"))
    out = reduce(DataFrame.unionByName, decided)
    return nodes.join(out.drop("level").withColumnRenamed("id", node), node)


def select_cells(nodes: DataFrame, edges: DataFrame, cap: int | None, depth: int, node: str = "class_id", known: DataFrame | None = None) -> DataFrame:
    """The selection for one cap.  Works on any graph of cells: ``nodes`` (id, level), ``edges`` (parent_id, dim, child_id)."""
    return select_sweep(nodes, edges, [cap], depth, node, known).drop("cap")


def initial_cost(classes: DataFrame, edges: DataFrame, depth: int, how: str = "tree") -> DataFrame:
    """class_id, cost before any selection: leaves at 1 and cheapest sums ("tree"), or covered tuples ("tuples")."""
    if how == "tuples":
        return classes.select("class_id", F.col("n_tuples").alias("cost"))
    return select_cells(classes.select("class_id", "level"), edges, None, depth).select("class_id", "cost")


def fill_values(selected: DataFrame, spec: CubeSpec, tuples: DataFrame | None = None) -> DataFrame:
    """States of derived classes become NULL.  With ``tuples`` the kept states are aggregated now (structure came first).

    Each tuple is routed to the kept masks that occur (at most 2^depth), so the work follows the kept classes only.
    """
    if tuples is None:
        return selected.select(*[F.when(F.col("kept"), F.col(c)).alias(c) if c in spec.states else F.col(c) for c in selected.columns])
    kept = selected.filter("kept")
    masks = sorted(r[0] for r in kept.select("mask").distinct().collect())  # at most 2^depth numbers
    routed = tuples.withColumn("mask", F.explode(F.array(*map(F.lit, masks)))) if masks else tuples.withColumn("mask", F.lit(0)).limit(0)
    cols = [F.when(F.expr(f"(mask & {1 << i}) <> 0"), F.col(k)) for i, k in enumerate(spec.keys)]
    sums = routed.withColumn("class_id", key_of("mask", cols)).join(kept.select("class_id"), "class_id", "left_semi").groupBy("class_id").agg(*merge(spec))
    return selected.drop(*spec.states).join(sums, "class_id", "left")


def node_graph(classes: DataFrame, cells: DataFrame, tree: DataFrame, spec: CubeSpec) -> tuple[DataFrame, DataFrame]:
    """Nodes and edges of the prefix tree, for ``select_cells``: a prefix node may drill, or stand for its class node.

    A node drills only up to the first later dimension its top cell binds; what lies beyond is reached through that child.
    """
    own = cells.select(key_of("mask", _c(spec, "c")).alias("path_id"), F.col("tmask").alias("own_mask"), F.col("class_id").alias("own_class"))
    nodes = cut(tree.select("path_id", F.col("depth").alias("level"), F.col("dim").alias("last"), F.col("class_id")).join(own, "path_id"), "nodes")
    last = reduce(lambda a, i: F.when(F.col(f"c{i}").isNotNull(), F.lit(i)).otherwise(a), range(spec.depth), F.lit(-1))
    down = cells.filter("mask <> 0").withColumn("dim", last)
    less = [F.when(F.col("dim") != i, F.col(f"c{i}")) for i in range(spec.depth)]
    upto = [F.when(F.col("dim") >= i, F.col(f"t{i}")).alias(f"u{i}") for i in range(spec.depth)]
    down = down.select("dim", key_of(F.expr("mask - shiftleft(1, dim)"), less).alias("parent_id"), *upto)
    down = down.select("dim", "parent_id", key_of(mask_of(_c(spec, "u")), _c(spec, "u")).alias("child_id"))
    near = F.expr("(own_mask & (shiftleft(1, dim) - 1) & ~(shiftleft(2, last) - 1)) = 0 AND dim > last")
    drills = down.join(nodes.select(F.col("path_id").alias("parent_id"), "own_mask", "last"), "parent_id").filter(near).select("parent_id", "dim", "child_id")
    stands = nodes.filter("class_id IS NULL").select(F.col("path_id").alias("parent_id"), F.lit(spec.depth).alias("dim"), F.col("own_class").alias("child_id"))
    return nodes.select("path_id", "level", "class_id"), drills.unionByName(stands)
