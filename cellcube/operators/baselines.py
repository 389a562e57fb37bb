"""What the bounded store is compared with."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cells import _c, enumerate_cells
from ..plans.spec import CubeSpec, distinct_tuples, key_of, merge
from ..sources.shared import cut
from ..sources.store import BoundedStore
from .maintain import _at_leaves, additive, propagate


def full_cube(tuples: DataFrame, spec: CubeSpec) -> DataFrame:
    """Every cell with its value; nothing is shared."""
    return enumerate_cells(tuples, spec).select(*_c(spec, "c"), "mask", "n_tuples", *spec.states)


def scan_query(tuples: DataFrame, queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """No materialization: each query aggregates the base.  qid, states, rows_read."""
    match = reduce(lambda a, b: a & b, [F.col(f"q{i}").isNull() | (F.col(f"q{i}") == F.col(k)) for i, k in enumerate(spec.keys)])
    q = queries.select("qid", *[f"q{i}" for i in range(spec.depth)])
    hits = tuples.join(F.broadcast(q), match)
    return queries.select("qid").join(hits.groupBy("qid").agg(*merge(spec), F.count("*").alias("rows_read")), "qid", "left")


def view_sizes(tuples: DataFrame, spec: CubeSpec, how: str = "exact") -> dict[int, int]:
    """Cells of every view (mask): counted in one pass, exactly or by sketch."""
    hashed = [F.xxhash64(F.lit(m), *[k for i, k in enumerate(spec.keys) if m >> i & 1]) for m in range(spec.full + 1)]
    if how == "exact":  # one grouped count per view over the cube's cells
        return {r[0]: r[1] for r in enumerate_cells(tuples, spec).groupBy("mask").count().collect()}  # 2^depth rows
    row = tuples.agg(*[F.approx_count_distinct(h).alias(str(m)) for m, h in enumerate(hashed)]).first()
    return {m: row[str(m)] for m in range(spec.full + 1)}


def greedy_views(sizes: dict[int, int], depth: int, k: int | None = None, budget: int | None = None) -> list[tuple[int, int]]:
    """(mask, benefit) in order of choice, the finest view first.

    Each step takes the view with the largest total saving for the group-bys it can answer, until ``k`` views or
    ``budget`` cells are reached.  Works on the 2^depth view sizes only.
    """
    full = (1 << depth) - 1
    now = {m: sizes[full] for m in sizes}
    chosen, cells = [(full, 0)], sizes[full]
    while len(chosen) < (k + 1 if k is not None else len(sizes)):
        gain = {v: sum(max(0, now[m] - sizes[v]) for m in sizes if v & m == m) for v in sizes if v not in dict(chosen)}
        best = max(gain, key=lambda v: (gain[v], -v), default=None)
        if best is None or gain[best] <= 0 or budget is not None and cells + sizes[best] > budget:
            break
        chosen.append((best, gain[best]))
        cells += sizes[best]
        now = {m: min(c, sizes[best]) if best & m == m else c for m, c in now.items()}
    return chosen


def view_query(tuples: DataFrame, spec: CubeSpec, mask: int, chosen: list[int], sizes: dict[int, int]) -> tuple[DataFrame, int]:
    """(cells of the asked group-by, the view that answers it): the smallest chosen view that binds all of its dimensions."""
    source = min((v for v in chosen if v & mask == mask), key=lambda v: sizes[v])
    view = tuples.groupBy(*[k for i, k in enumerate(spec.keys) if source >> i & 1]).agg(*merge(spec))
    return view.groupBy(*[k for i, k in enumerate(spec.keys) if mask >> i & 1]).agg(*merge(spec)), source


def class_store_merge(store: BoundedStore, new: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(classes, temporary classes): the baseline's batch maintenance.

    The changes alone are aggregated into temporary classes, all with values, and merged into every class that covers one.
    """
    from .maintain import insert_classes

    temporary = cut(enumerate_cells(cut(distinct_tuples(new, store.spec), "delta"), store.spec), "temporary")
    return insert_classes(store.classes, store.spec, new, temporary), temporary


def class_store_update_tuplewise(store: BoundedStore, deltas: DataFrame) -> DataFrame:
    """Applied deltas of the full class store, one change after the other: each covers every class above it."""
    leaves = _at_leaves(store, deltas).withColumn("change_id", F.monotonically_increasing_id())
    return propagate(store, cut(leaves, "changes"), ("change_id",))[0]


def single_tuple_condense(cells: DataFrame, spec: CubeSpec) -> tuple[DataFrame, DataFrame]:
    """Nodes and edges of a cube in which only cells over one tuple share a node (their tuple)."""
    own = key_of("mask", _c(spec, "c"))
    node = F.when(F.col("n_tuples") == 1, F.col("class_id")).otherwise(own)
    level = F.when(F.col("n_tuples") == 1, F.lit(spec.depth)).otherwise(F.bit_count("mask").cast("int"))
    named = cut(cells.select(*_c(spec, "c"), "mask", "n_tuples", node.alias("class_id"), level.alias("level")), "condensed")
    nodes = named.select("class_id", "level", "n_tuples").distinct()
    return nodes, _cell_edges(named, spec).filter("child_id <> parent_id")


def suffix_shared_graph(cells: DataFrame, spec: CubeSpec) -> tuple[DataFrame, DataFrame]:
    """Nodes and edges of a tree over dimension-ordered prefixes in which prefixes that lead to the same sub-cube are one node.

    A node stands for the last bound dimension and the cover set of a cell: two prefixes that end at one dimension
    and cover the same tuples have equal suffixes below them.  Prefixes of one cover that end at different
    dimensions stay apart, unlike classes.
    """
    last = reduce(lambda a, i: F.when(F.col(f"c{i}").isNotNull(), F.lit(i)).otherwise(a), range(spec.depth), F.lit(-1))
    node = F.xxhash64(F.lit("shared"), last, F.col("class_id"))
    named = cells.select(*_c(spec, "c"), "mask", "n_tuples", node.alias("class_id"), F.bit_count("mask").cast("int").alias("level"))
    named = cut(named, "shared")
    nodes = named.groupBy("class_id").agg(F.max("level").alias("level"), F.max("n_tuples").alias("n_tuples"))
    # the longest prefix of a node speaks for it, so every step leads to a finer level
    edges = _cell_edges(named, spec).distinct().filter("child_id <> parent_id")
    at = nodes.select("class_id", "level")
    edges = edges.join(at.toDF("parent_id", "pl"), "parent_id").join(at.toDF("child_id", "cl"), "child_id").filter("cl > pl")
    return nodes, edges.select("parent_id", "dim", "child_id")


def _cell_edges(named: DataFrame, spec: CubeSpec) -> DataFrame:
    """Edges between the nodes of cells and of the cells one bound dimension coarser (the last one taken back)."""
    last = reduce(lambda a, i: F.when(F.col(f"c{i}").isNotNull(), F.lit(i)).otherwise(a), range(spec.depth), F.lit(-1))
    down = named.filter("mask <> 0").withColumn("dim", last)
    less = [F.when(F.col("dim") != i, F.col(f"c{i}")) for i in range(spec.depth)]
    down = down.select("dim", F.col("class_id").alias("child_id"), key_of(F.expr("mask - shiftleft(1, dim)"), less).alias("cell"))
    up = named.select(key_of("mask", _c(spec, "c")).alias("cell"), F.col("class_id").alias("parent_id"), F.col("n_tuples").alias("pn"))
    return down.join(up, "cell").filter("pn > 1").select("parent_id", "dim", "child_id")


__all__ = ["additive", "class_store_merge", "class_store_update_tuplewise", "full_cube", "greedy_views", "scan_query", "single_tuple_condense", "suffix_shared_graph", "view_query", "view_sizes"]
