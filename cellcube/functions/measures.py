"""Cost and accuracy measures of a store."""

from __future__ import annotations

import time
from collections.abc import Callable

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..plans.cells import _c, enumerate_cells
from ..plans.spec import key_of
from ..sources.store import BoundedStore


def storage_units(store: BoundedStore, per_measure: bool = False) -> int:
    """Values kept; with ``per_measure`` times the number of measures."""
    return store.classes.filter("kept").count() * (len(store.spec.measures) if per_measure else 1)


def storage_report(store: BoundedStore) -> DataFrame:
    """n_classes, kept, derived, n_cells of the whole cube, and the kept share of each in per mille."""
    cells = enumerate_cells(store.tuples, store.spec).agg(F.count("*").alias("n_cells"))
    mine = store.classes.agg(F.count("*").alias("n_classes"), F.count_if("kept").alias("kept"), F.count_if(~F.col("kept")).alias("derived"))
    both = mine.crossJoin(cells)  # one row each
    return both.withColumn("of_classes", F.expr("1000 * kept div n_classes")).withColumn("of_cells", F.expr("1000 * kept div n_cells"))


def structure_size(store: BoundedStore) -> DataFrame:
    """part, n: rows of every relation besides the values."""
    parts = [store.edges.groupBy(F.concat(F.lit("edges_"), "kind").alias("part")).agg(F.count("*").alias("n"))]
    for name in ("sources", "feeds"):
        if name in store.parts:
            parts.append(store.parts[name].agg(F.count("*").alias("n")).select(F.lit(name).alias("part"), "n"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def query_cost(answers: DataFrame) -> DataFrame:
    """cost, n: how many queries read how many values."""
    return answers.groupBy(F.col("cost").cast("bigint").alias("cost")).agg(F.count("*").alias("n"))


def cost_histogram(costs: DataFrame) -> DataFrame:
    """cost, n over classes, for instance of the costs before any selection."""
    return costs.groupBy("cost").agg(F.count("*").alias("n"))


def check_child_sums(store: BoundedStore) -> DataFrame:
    """Violations of "a class is the sum of its children on any one drillable dimension" (needs a full class store)."""
    values = store.classes.select("class_id", "cnt", *[f"sum_{m.name}" for m in store.spec.measures])
    adds = values.columns[1:]
    kids = store.any_edges.join(values.withColumnRenamed("class_id", "child_id"), "child_id").groupBy(F.col("parent_id").alias("class_id"), "dim").agg(*[F.sum(c).alias(f"_{c}") for c in adds])
    wrong = F.lit(False)
    for c in adds:
        wrong = wrong | (F.col(c) != F.col(f"_{c}"))
    return kids.join(values, "class_id").filter(wrong)


def verify_store(store: BoundedStore) -> DataFrame:
    """Cells whose answer from the store differs from direct aggregation, in either direction; none is right."""
    from ..operators.query import answer

    spec = store.spec
    cells = enumerate_cells(store.tuples, spec)
    direct = cells.select(key_of("mask", _c(spec, "c")).alias("cell"), "class_id", *spec.states)
    got = answer(store, direct.select(F.col("cell").alias("qid"), "class_id")).drop("cost").withColumnRenamed("qid", "cell")
    direct = direct.select("cell", *spec.states)
    got = got.select(direct.columns)
    return direct.exceptAll(got).unionByName(got.exceptAll(direct))


def build_cost(store: BoundedStore) -> DataFrame:
    """temporary (cells aggregated by a build with values), needed (kept classes): measure work the structure-first build avoids."""
    cells = enumerate_cells(store.tuples, store.spec).agg(F.count("*").alias("temporary"))
    return cells.crossJoin(store.classes.agg(F.count_if("kept").alias("needed")))  # one row each


def maintenance_cost(applied: DataFrame, calls: DataFrame) -> DataFrame:
    """touched (kept classes that change) and calls (messages passed along feeds)."""
    return applied.agg(F.count("*").alias("touched")).crossJoin(calls.agg(F.count("*").alias("calls")))  # one row each


def timed(run: Callable[[], DataFrame]) -> float:
    """Seconds to compute all rows of a query, without storing them."""
    began = time.perf_counter()
    run().write.format("noop").mode("overwrite").save()
    return time.perf_counter() - began
