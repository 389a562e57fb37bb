"""Deterministic query and change workloads on a cube."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..plans.spec import CubeSpec


def numbered(tuples: DataFrame, spec: CubeSpec) -> DataFrame:
    """Distinct tuples with a position i from 0, in the order of a hash of their codes: stable in any partitioning."""
    order = F.xxhash64(*spec.keys)
    return tuples.select(*spec.keys, F.row_number().over(Window.orderBy(order, *spec.keys)).alias("i")).withColumn("i", (F.col("i") - 1).cast("bigint"))


def point_queries(tuples: DataFrame, spec: CubeSpec, n: int = 1000) -> DataFrame:
    """qid, q0..: query i takes a spread-out tuple and keeps the dimensions of a bit pattern; every tenth asks for an empty cell.

    Only ``n`` tuples are picked, by the smallest hashes, so no global order over the base is needed.
    """
    picked = tuples.select(*spec.keys).orderBy(F.xxhash64(*spec.keys), *spec.keys).limit(n)
    rows = picked.withColumn("qid", F.row_number().over(Window.orderBy(F.xxhash64(*spec.keys), *spec.keys)) - 1)  # n rows
    bits = (F.col("qid") * 104729) % (spec.full + 1)
    q = [F.when(F.expr(f"((qid * 104729) % {spec.full + 1} & {1 << i}) <> 0"), F.col(k)) for i, k in enumerate(spec.keys)]
    out = rows.select(F.col("qid").cast("bigint").alias("qid"), bits.alias("bits"), *[c.alias(f"q{i}") for i, c in enumerate(q)])
    first = F.lit(None)
    for i in reversed(range(spec.depth)):
        first = F.when(F.col(f"q{i}").isNotNull(), F.lit(i)).otherwise(first)
    out = out.withColumn("first", first)
    return out.select("qid", *[F.when((F.col("qid") % 10 == 9) & (F.col("first") == i), F.lit(-987654321)).otherwise(F.col(f"q{i}")).cast("bigint").alias(f"q{i}") for i in range(spec.depth)])


def range_queries(tuples: DataFrame, spec: CubeSpec, n: int = 1000) -> DataFrame:
    """qid, dim, lo, hi: the bound dimensions of point queries, up to three of them widened by 1 to 10."""
    q = point_queries(tuples, spec, n)
    rows = q.select("qid", F.posexplode(F.array(*[f"q{i}" for i in range(spec.depth)])).alias("dim", "code")).filter("code IS NOT NULL")
    rows = rows.withColumn("nth", F.row_number().over(Window.partitionBy("qid").orderBy("dim")))
    width = F.when(F.col("nth") <= 1 + F.col("qid") % 3, 1 + F.col("qid") % 10).otherwise(0)
    return rows.select("qid", "dim", F.col("code").alias("lo"), (F.col("code") + width).alias("hi"))
