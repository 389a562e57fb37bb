"""SQL surface of a store: group-bys answered from it, views over its relations, a table function of group-by masks."""

from __future__ import annotations

from collections.abc import Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import udtf

from ..plans.spec import key_of, render
from ..sources.store import BoundedStore
from .query import point_query


@udtf(returnType="mask int, level int")
class CubeMasks:
    """The group-bys of a cube: one row per subset of its dimensions."""

    def eval(self, depth: int) -> Iterator[tuple[int, int]]:
        for mask in range(1 << depth):
            yield mask, mask.bit_count()


class CubeRouter:
    """Answers group-bys over a cube's dimensions from its store instead of the base."""

    def __init__(self, store: BoundedStore):
        self.store = store

    def group_by(self, names: list[str], where: dict[str, int] | None = None) -> DataFrame:
        """One row per non-empty group of the dimensions ``names``, rendered, with all states; ``where`` fixes codes of some dimensions.

        The groups are the distinct projections of the store's tuples; their values come from at most cap kept classes each.
        """
        spec = self.store.spec
        at = {d.name: i for i, d in enumerate(spec.dims)}
        fixed = {at[n]: v for n, v in (where or {}).items()}
        bound = sorted({at[n] for n in names} | set(fixed))
        tuples = self.store.tuples
        for i, v in fixed.items():
            tuples = tuples.filter(F.col(f"k{i}") == v)
        q = [F.col(f"k{i}").alias(f"q{i}") if i in bound else F.lit(None).cast("bigint").alias(f"q{i}") for i in range(spec.depth)]
        cells = tuples.select(*q).distinct().withColumn("qid", key_of(F.lit(sum(1 << i for i in bound)), [f"q{i}" for i in range(spec.depth)]))
        got = render(cells.join(point_query(self.store, cells), "qid"), spec, self.store.words, "q")
        return got.select(*names, *spec.states)

    def register(self, spark: SparkSession, prefix: str) -> None:
        """Views <prefix>_classes (kept and derived, rendered) and <prefix>_sources, and the table function cube_masks."""
        spec = self.store.spec
        named = render(self.store.classes, spec, self.store.words)
        named.select("class_id", *[d.name for d in spec.dims], "n_tuples", "cost", "kept", *spec.states).createOrReplaceTempView(f"{prefix}_classes")
        self.store.sources.createOrReplaceTempView(f"{prefix}_sources")
        spark.udtf.register("cube_masks", CubeMasks)
