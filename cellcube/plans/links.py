"""Where values come from and where changes go.

``sources``: for every class the kept classes that rebuild it (itself when
kept, at most cap otherwise).  ``feeds``: for every kept class over several
tuples the kept finer classes whose changes it takes up.  Sources partition a
class's cover set, so a change arrives exactly once.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..sources.shared import cut


def sources(selected: DataFrame, edges: DataFrame, depth: int, known: DataFrame | None = None) -> DataFrame:
    """class_id, source_id, for every class of ``selected`` and of ``known`` (the same two columns, found before)."""
    parts = [cut(selected.filter("kept").select("class_id", F.col("class_id").alias("source_id")), "sources")]
    if known is not None:
        parts.append(known.select("class_id", "source_id"))
    plan = selected.filter("NOT kept").select(F.col("class_id").alias("parent_id"), F.col("plan_dim").alias("dim"), F.col("level").alias("at"))
    chosen = cut(edges.select("parent_id", "dim", "child_id").join(plan, ["parent_id", "dim"]), "chosen")
    for level in range(depth - 1, -1, -1):
        found = reduce(DataFrame.unionByName, parts).select(F.col("class_id").alias("child_id"), "source_id")
        here = chosen.filter(F.col("at") == level).join(found, "child_id")
        parts.append(cut(here.select(F.col("parent_id").alias("class_id"), "source_id"), "sources"))
    return reduce(DataFrame.unionByName, parts)


def feeds(selected: DataFrame, edges: DataFrame, any_edges: DataFrame, source: DataFrame, every: DataFrame | None = None) -> DataFrame:
    """src_id, src_level, dst_id, dst_level.  A leaf over several tuples feeds from its cheapest unbound dimension.

    ``every``: all classes with cost and level, where ``selected`` are some of them (only those get feeds).
    """
    every = selected if every is None else every
    targets = selected.filter("kept AND n_tuples > 1")
    planned = targets.filter("NOT leaf").select(F.col("class_id").alias("parent_id"), F.col("plan_dim").alias("dim"))
    leaves = targets.filter("leaf").select(F.col("class_id").alias("parent_id"))
    cost = every.select(F.col("class_id").alias("child_id"), "cost")
    open_edges = any_edges.select("parent_id", "dim", "child_id").join(leaves, "parent_id", "left_semi")
    cheapest = open_edges.join(cost, "child_id").groupBy("parent_id", "dim").agg(F.sum("cost").alias("c")).groupBy("parent_id").agg(F.min(F.struct("c", "dim")).alias("b")).select("parent_id", F.col("b.dim").alias("dim"))
    steps = edges.select("parent_id", "dim", "child_id").join(planned, ["parent_id", "dim"]).unionByName(open_edges.join(cheapest, ["parent_id", "dim"]).select("parent_id", "dim", "child_id"))
    pairs = steps.join(source.select(F.col("class_id").alias("child_id"), "source_id"), "child_id").select(F.col("source_id").alias("src_id"), F.col("parent_id").alias("dst_id"))
    level = every.select("class_id", "level")
    return pairs.join(level.toDF("src_id", "src_level"), "src_id").join(level.toDF("dst_id", "dst_level"), "dst_id").select("src_id", "src_level", "dst_id", "dst_level")
