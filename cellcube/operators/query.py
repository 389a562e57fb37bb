"""Point and range queries on a store.

A query binds some dimensions; it is answered from the class with the same
cover set.  Locating it and folding its sources are equi-joins, so a batch of
queries of any size stays distributed.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec, key_of, mask_of, merge
from ..sources.shared import cut
from ..sources.store import BoundedStore


def coded_queries(queries: DataFrame, spec: CubeSpec) -> DataFrame:
    """qid, q0.. (codes, NULL is ALL) with mask and the key of the queried cell."""
    q = [f"q{i}" for i in range(spec.depth)]
    return queries.select("qid", *q).withColumn("mask", mask_of(q)).withColumn("cell", key_of("mask", q))


def locate_contain(store: BoundedStore, queries: DataFrame) -> DataFrame:
    """qid, class_id: the class over most tuples among those that agree with the query on its bound dimensions.

    A queried cell that is a top cell is found by its id; only the masks of the other queries are laid over the classes.
    """
    d = store.spec.depth
    known = store.classes.select("class_id", F.col("class_id").alias("cell"))
    direct = cut(queries.select("qid", "cell", "mask").join(known, "cell", "left"), "direct")
    hit = direct.filter("class_id IS NOT NULL").select("qid", "class_id")
    rest = direct.filter("class_id IS NULL").select("qid", "cell", "mask")
    masks = sorted(r[0] for r in rest.select("mask").distinct().collect())  # at most 2^depth numbers
    if not masks:
        return hit
    fit = store.classes.withColumn("m", F.explode(F.expr(f"filter(array({', '.join(map(str, masks))}), m -> m <> mask AND (mask & m) = m)")))
    cell = key_of("m", [F.when(F.expr(f"(m & {1 << i}) <> 0"), F.col(f"t{i}")) for i in range(d)])
    names = fit.select(cell.alias("cell"), "class_id", "n_tuples")
    return hit.unionByName(rest.select("qid", "cell").join(names, "cell").groupBy("qid").agg(F.max_by("class_id", "n_tuples").alias("class_id")))


def locate_walk(store: BoundedStore, queries: DataFrame) -> DataFrame:
    """qid, class_id: from ALL, one edge per bound dimension unless the class already binds it."""
    d = store.spec.depth
    tops = store.classes.select("class_id", F.col("mask").alias("top_mask"), *[f"t{i}" for i in range(d)])
    root = store.classes.orderBy("level", F.desc("n_tuples")).limit(1).select("class_id")
    at = queries.join(F.broadcast(root), F.lit(True))
    for i in range(d):
        here = at.join(tops.select("class_id", F.col(f"t{i}").alias("bound")), "class_id")
        edge = store.any_edges.filter(F.col("dim") == i).select(F.col("parent_id").alias("class_id"), F.col("label").alias(f"q{i}"), F.col("child_id"))
        stay = here.filter(F.col(f"q{i}").isNull() | (F.col("bound") == F.col(f"q{i}"))).drop("bound")
        move = here.filter(F.col(f"q{i}").isNotNull() & F.col("bound").isNull()).drop("bound").join(edge, ["class_id", f"q{i}"]).drop("class_id").withColumnRenamed("child_id", "class_id")
        at = cut(stay.unionByName(move), "walk")
    return at.select("qid", "class_id")


def answer(store: BoundedStore, located: DataFrame, how: str = "sources") -> DataFrame:
    """qid, states, cost (values read).  ``how``: "sources" (one join), "plan" (stored dimension, level by level), "search" (cheapest dimension found again)."""
    if how == "sources":
        reads = located.join(store.sources, "class_id").select("qid", "source_id")
    else:
        reads = _drilled(store, located, how)
    values = store.classes.filter("kept").select(F.col("class_id").alias("source_id"), *store.spec.states)
    return reads.join(values, "source_id").groupBy("qid").agg(*merge(store.spec), F.count("*").alias("cost"))


def _drilled(store: BoundedStore, located: DataFrame, how: str) -> DataFrame:
    info = store.classes.select("class_id", "kept", "plan_dim", "cost")
    edges = store.edges.select(F.col("parent_id").alias("class_id"), "dim", "child_id")
    at, done = located, []
    for _ in range(store.spec.depth + 1):
        here = cut(at.join(info, "class_id"), "drill")
        done.append(here.filter("kept").select("qid", F.col("class_id").alias("source_id")))
        open_ = here.filter("NOT kept")
        if how == "plan":
            at = open_.join(edges.withColumnRenamed("dim", "plan_dim"), ["class_id", "plan_dim"]).select("qid", F.col("child_id").alias("class_id"))
            continue
        costs = edges.join(open_.select("class_id").distinct(), "class_id").join(info.select(F.col("class_id").alias("child_id"), F.col("cost").alias("c")), "child_id")
        best = costs.groupBy("class_id", "dim").agg(F.sum("c").alias("c")).groupBy("class_id").agg(F.min(F.struct("c", "dim")).alias("b")).select("class_id", F.col("b.dim").alias("dim"))
        at = open_.join(best, "class_id").join(edges, ["class_id", "dim"]).select("qid", F.col("child_id").alias("class_id"))
    return reduce(DataFrame.unionByName, done)


def point_query(store: BoundedStore, queries: DataFrame, how: str = "sources", locate: str = "contain") -> DataFrame:
    """qid, states, cost, found.  A query without tuples has NULL states and cost 0."""
    coded = coded_queries(queries, store.spec)
    located = (locate_walk if locate == "walk" else locate_contain)(store, coded)
    return queries.select("qid").join(answer(store, located, how), "qid", "left").withColumn("found", F.col("cost").isNotNull()).withColumn("cost", F.coalesce("cost", F.lit(0)))


def range_cells(store: BoundedStore, ranges: DataFrame) -> DataFrame:
    """qid, q0.., mask, cell: the non-empty cells that a range query asks for.

    ``ranges``: qid, dim, lo, hi (codes; NULL ends are open), one row per bound dimension.  Only cells that some tuple
    falls into come up: never the product of the ranges.
    """
    d = store.spec.depth
    wide = ranges.groupBy("qid").agg(*[f(F.when(F.col("dim") == i, F.col(c))).alias(f"{c}{i}") for i in range(d) for c, f in (("lo", F.max), ("hi", F.max))], F.bit_or(F.expr("shiftleft(1, dim)")).alias("mask"))
    inside = reduce(lambda a, b: a & b, [F.expr(f"(mask & {1 << i}) = 0") | ((F.col(f"k{i}") >= F.coalesce(f"lo{i}", F.col(f"k{i}"))) & (F.col(f"k{i}") <= F.coalesce(f"hi{i}", F.col(f"k{i}")))) for i in range(d)])
    # the codes inside each range, from the distinct values of the dimension; tuples meet a query by its fewest codes
    tuples = store.tuples.select(*store.spec.keys)
    codes = tuples.select(F.explode(F.array(*[F.struct(F.lit(i).alias("dim"), F.col(k).alias("code")) for i, k in enumerate(store.spec.keys)])).alias("v")).select("v.dim", "v.code").distinct()
    spans = cut(codes.join(ranges, "dim").filter("code >= coalesce(lo, code) AND code <= coalesce(hi, code)").select("qid", "dim", "code"), "spans")
    fewest = spans.groupBy("qid", "dim").agg(F.count("*").alias("n")).groupBy("qid").agg(F.min(F.struct("n", "dim")).alias("b")).select("qid", F.col("b.dim").alias("dim"))
    chosen = cut(spans.join(fewest, ["qid", "dim"]), "chosen")
    met = [tuples.join(chosen.filter(F.col("dim") == i).select("qid", F.col("code").alias(k)), k).select("qid", *store.spec.keys) for i, k in enumerate(store.spec.keys)]
    hits = reduce(DataFrame.unionByName, met).join(wide, "qid").filter(inside)
    q = [F.when(F.expr(f"(mask & {1 << i}) <> 0"), F.col(f"k{i}")).alias(f"q{i}") for i in range(d)]
    return hits.select("qid", "mask", *q).distinct().withColumn("cell", key_of("mask", [f"q{i}" for i in range(d)]))


def range_query(store: BoundedStore, ranges: DataFrame, result: str = "cells") -> DataFrame:
    """``result``: "cells" gives qid, q0.., states, cost per matched cell; "total" folds them to one row per query."""
    d = store.spec.depth
    cells = cut(range_cells(store, ranges).withColumn("cell_no", key_of("qid", ["cell"])), "ranges")
    located = locate_contain(store, cells.select(F.col("cell_no").alias("qid"), "mask", "cell"))
    values = answer(store, located).withColumnRenamed("qid", "cell_no")
    out = cells.select("cell_no", "qid", *[f"q{i}" for i in range(d)]).join(values, "cell_no").drop("cell_no")
    if result == "cells":
        return out
    return out.groupBy("qid").agg(*merge(store.spec), F.sum("cost").alias("cost"), F.count("*").alias("n_cells"))
