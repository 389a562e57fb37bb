"""Stores: a class store keeps every value, a bounded store only those the cap demands."""

from __future__ import annotations

import json
from dataclasses import dataclass, field

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.cells import classes_of, drill_edges, enumerate_cells
from ..plans.links import feeds as build_feeds
from ..plans.links import sources as build_sources
from ..plans.select import fill_values, select_cells
from ..plans.spec import CubeSpec, Dim, Measure, dictionary, distinct_tuples
from .shared import cut

PARTS = ("classes", "edges", "any_edges", "sources", "feeds", "tuples", "words")


@dataclass
class BoundedStore:
    """Relations of one cube.  ``cap=1`` is the full class store."""

    spec: CubeSpec
    cap: int
    drillable: str
    parts: dict[str, DataFrame] = field(default_factory=dict)

    def __getattr__(self, name: str) -> DataFrame:
        if name in PARTS:
            return self.__dict__["parts"][name]
        raise AttributeError(name)

    @classmethod
    def build(cls, base: DataFrame, spec: CubeSpec, cap: int = 2, drillable: str = "suffix", feeds: bool = True, how: str = "cube") -> BoundedStore:
        """Structure, costs, selection, values, sources and (optionally) feeds."""
        return cls.from_tuples(cut(distinct_tuples(base, spec), "tuples"), dictionary(base, spec), spec, cap, drillable, feeds, how)

    @classmethod
    def from_tuples(cls, tuples: DataFrame, words: DataFrame, spec: CubeSpec, cap: int = 2, drillable: str = "suffix", feeds: bool = True, how: str = "cube") -> BoundedStore:
        cells = cut(enumerate_cells(tuples, spec, how), "cells")
        classes = cut(classes_of(cells, spec), "classes")
        any_edges = cut(drill_edges(classes, cells, spec, "any"), "edges")
        # the suffix edges are those that drill past the parent's last bound dimension
        edges = any_edges if drillable == "any" else any_edges.join(classes.select(F.col("class_id").alias("parent_id"), "last_dim"), "parent_id").filter("dim > last_dim").drop("last_dim")
        if drillable != "any":
            edges = cut(edges, "edges")
        selected = cut(fill_values(select_cells(classes, edges, cap, spec.depth), spec), "selected")
        out = cls(spec, cap, drillable, {"classes": selected, "edges": edges, "any_edges": any_edges, "tuples": tuples, "words": words})
        out.parts["sources"] = build_sources(selected, edges, spec.depth)
        if feeds:
            out.parts["feeds"] = cut(build_feeds(selected, edges, any_edges, out.sources), "feeds")
        return out

    def write(self, path: str) -> None:
        """All relations below ``path``; classes partitioned by level and sorted, so queries prune by level and mask."""
        for name, df in self.parts.items():
            if name == "classes":
                df.repartition("level").sortWithinPartitions("mask", "class_id").write.partitionBy("level").parquet(f"{path}/{name}")
            else:
                df.write.parquet(f"{path}/{name}")
        about = {"cap": self.cap, "drillable": self.drillable, "parts": list(self.parts), "name": self.spec.name, "dims": [[d.name, d.expr] for d in self.spec.dims], "measures": [[m.name, m.expr] for m in self.spec.measures]}
        spark = self.classes.sparkSession
        spark.createDataFrame([(json.dumps(about),)], "value string").coalesce(1).write.text(f"{path}/about")

    @classmethod
    def read(cls, spark: SparkSession, path: str) -> BoundedStore:
        about = json.loads(spark.read.text(f"{path}/about").first()[0])
        spec = CubeSpec(about["name"], tuple(Dim(*d) for d in about["dims"]), tuple(Measure(*m) for m in about["measures"]))
        return cls(spec, about["cap"], about["drillable"], {p: spark.read.parquet(f"{path}/{p}") for p in about["parts"]})


class ClassStore(BoundedStore):
    """The baseline: every class keeps its value and answers at cost 1."""

    @classmethod
    def build(cls, base: DataFrame, spec: CubeSpec, feeds: bool = True, how: str = "cube", **_: object) -> ClassStore:
        got = BoundedStore.build(base, spec, 1, "suffix", feeds, how)
        return cls(spec, 1, "suffix", got.parts)
