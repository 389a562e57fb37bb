"""What a cube is made of, and how base rows become coded distinct tuples.

A dimension value becomes a 64-bit code: integers are their own code, other
types are hashed (a dictionary keeps code and text, so no sort or join is
needed to encode).  A NULL value has a reserved code; ALL is a NULL code in a
cell.  Measures are integers (cents, percents) so sums do not depend on order.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

#: Code of a NULL dimension value.
NULL_CODE = -(1 << 63)
ALL_TEXT, NULL_TEXT = "*", "∅"


@dataclass(frozen=True)
class Dim:
    name: str
    expr: str  # Spark SQL
    duck: str | None = None  # the same in DuckDB, where it differs


@dataclass(frozen=True)
class Measure:
    name: str
    expr: str
    duck: str | None = None


@dataclass(frozen=True)
class CubeSpec:
    """Dimension order matters: with ``drillable="suffix"`` it decides which classes may drill where."""

    name: str
    dims: tuple[Dim, ...]
    measures: tuple[Measure, ...]

    @property
    def depth(self) -> int:
        return len(self.dims)

    @property
    def full(self) -> int:
        return (1 << len(self.dims)) - 1

    @property
    def keys(self) -> list[str]:
        return [f"k{i}" for i in range(self.depth)]

    @property
    def states(self) -> list[str]:
        return ["cnt"] + [f"{a}_{m.name}" for m in self.measures for a in ("sum", "min", "max")]

    def reordered(self, order: list[int]) -> CubeSpec:
        return CubeSpec(f"{self.name}_reordered", tuple(self.dims[i] for i in order), self.measures)

    def first(self, n: int) -> CubeSpec:
        return CubeSpec(f"{self.name}_{n}d", self.dims[:n], self.measures)

    def measured(self, n: int) -> CubeSpec:
        return CubeSpec(f"{self.name}_{n}m", self.dims, self.measures[:n])

    def validate(self, base: DataFrame) -> None:
        """Fails early, on the driver, where the spec does not fit the schema."""
        if not 1 <= self.depth <= 20:
            raise ValueError("between 1 and 20 dimensions are supported")
        if len({d.name for d in self.dims}) < self.depth:
            raise ValueError("dimension names repeat")
        base.select(*[F.expr(d.expr).alias(d.name) for d in self.dims], *[F.expr(m.expr).cast("bigint").alias(f"m_{m.name}") for m in self.measures])


def merge(spec: CubeSpec, prefix: str = "") -> list[Column]:
    """Aggregates that merge the states of ``spec``."""
    out = [F.sum(f"{prefix}cnt").alias("cnt")]
    for m in spec.measures:
        out += [F.sum(f"{prefix}sum_{m.name}").alias(f"sum_{m.name}"), F.min(f"{prefix}min_{m.name}").alias(f"min_{m.name}"), F.max(f"{prefix}max_{m.name}").alias(f"max_{m.name}")]
    return out


def is_code(dtype: T.DataType) -> bool:
    return isinstance(dtype, (T.ByteType, T.ShortType, T.IntegerType, T.LongType))


def code(value: Column, dtype: T.DataType) -> Column:
    own = value.cast("bigint") if is_code(dtype) else F.xxhash64(value.cast("string"))
    return F.when(value.isNull(), F.lit(NULL_CODE)).otherwise(own)


def encode(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """k0.., m_<measure>: one coded row per base row."""
    spec.validate(base)
    raw = base.select(*[F.expr(d.expr).alias(f"_{i}") for i, d in enumerate(spec.dims)], *[F.expr(m.expr).cast("bigint").alias(f"m_{m.name}") for m in spec.measures])
    return raw.select(*[code(F.col(f"_{i}"), raw.schema[f"_{i}"].dataType).alias(f"k{i}") for i in range(spec.depth)], *[f"m_{m.name}" for m in spec.measures])


def distinct_tuples(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """k0.. and the states of every distinct dimension tuple."""
    aggs = [F.count("*").alias("cnt")]
    for m in spec.measures:
        c = f"m_{m.name}"
        aggs += [F.sum(c).alias(f"sum_{m.name}"), F.min(c).alias(f"min_{m.name}"), F.max(c).alias(f"max_{m.name}")]
    return encode(base, spec).groupBy(*spec.keys).agg(*aggs)


def dictionary(base: DataFrame, spec: CubeSpec) -> DataFrame:
    """dim, code, value: the texts of hashed dimensions (integers need none)."""
    raw = base.select(*[F.expr(d.expr).alias(f"_{i}") for i, d in enumerate(spec.dims)])
    parts = [raw.select(F.lit(i).alias("dim"), code(F.col(f"_{i}"), raw.schema[f"_{i}"].dataType).alias("code"), F.col(f"_{i}").cast("string").alias("value")).filter("value IS NOT NULL").distinct() for i in range(spec.depth) if not is_code(raw.schema[f"_{i}"].dataType)]
    empty = raw.sparkSession.createDataFrame([], "dim int, code bigint, value string")
    return reduce(DataFrame.unionByName, parts, empty)


def mask_of(cols: list[str]) -> Column:
    return reduce(lambda a, b: a + b, [F.when(F.col(c).isNotNull(), F.lit(1 << i)).otherwise(F.lit(0)) for i, c in enumerate(cols)])


def key_of(mask: Column | str, cols: list[str | Column]) -> Column:
    """64-bit id of a cell.  NULL codes add nothing to the hash, the mask tells cells apart."""
    return F.xxhash64(F.col(mask) if isinstance(mask, str) else mask, *cols)


def render(df: DataFrame, spec: CubeSpec, words: DataFrame, prefix: str = "t") -> DataFrame:
    """Code columns ``prefix``0.. as text columns named after the dimensions."""
    hashed = {r[0] for r in words.select("dim").distinct().collect()}  # dimension numbers only
    for i, d in enumerate(spec.dims):
        c = f"{prefix}{i}"
        text = F.col(c).cast("string")
        if i in hashed:
            df = df.join(words.filter(F.col("dim") == i).select(F.col("code").alias(c), F.col("value").alias(f"_v{i}")), c, "left")
            text = F.col(f"_v{i}")
        df = df.withColumn(d.name, F.when(F.col(c).isNull(), ALL_TEXT).when(F.col(c) == NULL_CODE, NULL_TEXT).otherwise(text))
    return df
