"""Cubes over the given tables, and deterministic queries and changes on them."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession

from ..plans.spec import CubeSpec, Dim, Measure

#: Multipliers of l_orderkey mod 1000003, l_partkey, l_suppkey, l_linenumber and cents, by dimension.
MIXES = [
    (7919, 104729, 611953, 15485863, 32452843),
    (15485863, 7919, 104729, 611953, 49979687),
    (611953, 32452843, 7919, 104729, 67867967),
    (104729, 15485863, 32452843, 7919, 86028121),
    (32452843, 611953, 15485863, 49979687, 7919),
    (49979687, 67867967, 86028121, 32452843, 104729),
]
PRIME = 1000003
CENTS = "CAST(ROUND(l_extendedprice * 100) AS BIGINT)"
ORDER_KEYS = ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey", CENTS)
ORDER = ", ".join(ORDER_KEYS)
SHIP_DAY = ("datediff(l_shipdate, DATE '1995-01-01')", "date_diff('day', TIMESTAMP '1995-01-01', l_shipdate)")
EXAMPLE = [("S1", "P1", "s", 6), ("S1", "P2", "s", 12), ("S2", "P1", "f", 9)]


def zipf_rank(h: str, s: float, n: int = 100) -> str:
    """SQL for 1 + the number of thresholds at or below ``h``, as a balanced tree of comparisons (both engines fold it alike)."""
    weights = [r**-s for r in range(1, n + 1)]
    total, at, limits = sum(weights), 0.0, []
    for w in weights:
        at += w
        limits.append(round(PRIME * at / total))

    def tree(lo: int, hi: int) -> str:  # rank lies in [lo, hi]
        if lo == hi:
            return str(lo)
        mid = (lo + hi) // 2
        return f"CASE WHEN {h} < {limits[mid - 1]} THEN {tree(lo, mid)} ELSE {tree(mid + 1, hi)} END"

    return tree(1, n)


def _zipf(s: float) -> CubeSpec:
    dims = []
    for j, (a, b, c, d, e) in enumerate(MIXES, 1):
        h = f"h{j}"
        dims.append(Dim(f"z{j}", zipf_rank(h, s)))
    return CubeSpec(f"zipf{s:g}".replace(".", ""), tuple(dims), (Measure("cents", CENTS),))


def _zipf_columns() -> str:
    return ", ".join(f"({a} * (l_orderkey % {PRIME}) + {b} * l_partkey + {c} * l_suppkey + {d} * CAST(l_linenumber AS BIGINT) + {e} * {CENTS}) % {PRIME} AS h{j}" for j, (a, b, c, d, e) in enumerate(MIXES, 1))


@dataclass(frozen=True)
class Cube:
    spec: CubeSpec
    sql: str  # the base rows, over the tables as views
    duck_sql: str | None = None  # where DuckDB needs other words

    def base(self, spark: SparkSession, sf_dir: str) -> DataFrame:
        return run_sql(spark, sf_dir, self.sql)


TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def run_sql(spark: SparkSession, sf_dir: str, sql: str) -> DataFrame:
    """Spark SQL over the tables of a directory, read as {table}; no view is registered."""
    return spark.sql(sql, **{t: spark.read.parquet(f"{sf_dir}/{t}.parquet") for t in TABLES if "{" + t + "}" in sql})


def _line(where: str = "", limit: int | None = None, offset: int = 0, more: str = "") -> str:
    if limit is None:
        return f"SELECT *{more} FROM {{lineitem}} {where}"
    return f"SELECT *{more} FROM (SELECT * FROM {{lineitem}} ORDER BY {ORDER} LIMIT {limit} OFFSET {offset})" if offset else f"SELECT *{more} FROM (SELECT * FROM {{lineitem}} ORDER BY {ORDER} LIMIT {limit})"


def example() -> Cube:
    rows = ", ".join(f"('{a}', '{b}', '{c}', {v})" for a, b, c, v in EXAMPLE)
    return Cube(CubeSpec("ex", (Dim("store", "store"), Dim("product", "product"), Dim("season", "season")), (Measure("price", "price"),)), f"SELECT * FROM (VALUES {rows}) AS t(store, product, season, price)")


def shop() -> Cube:
    """The worked example's shape over lineitem: store, product and season, with the price in cents."""
    month = "month(l_shipdate)"
    dims = (
        Dim("store", "concat('S', l_suppkey % 10)"), Dim("product", "concat('P', l_partkey % 20)"),
        Dim("season", f"CASE WHEN {month} BETWEEN 3 AND 8 THEN 's' ELSE 'f' END"),
    )
    return Cube(CubeSpec("shop", dims, (Measure("price", CENTS),)), _line())


def zipf(limit: int | None = 20_000, s: float = 1.0, offset: int = 0) -> Cube:
    return Cube(_zipf(s), _line(limit=limit, offset=offset, more=f", {_zipf_columns()}"))


def weather(limit: int | None = 20_000, offset: int = 0) -> Cube:
    day, duck = SHIP_DAY
    solar = "(({0} % 8) * 23 + (l_partkey * 7) % 152) % 179"
    dims = (
        Dim("longitude", "(l_partkey * 13) % 352"), Dim("solar", solar.format(day), solar.format(duck)), Dim("latitude", "(l_partkey * 7) % 152"),
        Dim("present", f"{CENTS} % 101"), Dim("change", "CAST(l_quantity AS INT) % 10"), Dim("hour", f"{day} % 8", f"{duck} % 8"),
    )
    measures = (Measure("cents", CENTS), Measure("quantity", "CAST(l_quantity AS BIGINT)"), Measure("discount", "CAST(ROUND(l_discount * 100) AS BIGINT)"), Measure("tax", "CAST(ROUND(l_tax * 100) AS BIGINT)"), Measure("one", "CAST(1 AS BIGINT)"))
    return Cube(CubeSpec("weather", dims, measures), _line(limit=limit, offset=offset))


def retail() -> Cube:
    dims = (Dim("l_returnflag", "l_returnflag"), Dim("l_linestatus", "l_linestatus"), Dim("ship_year", "year(l_shipdate)"), Dim("l_linenumber", "l_linenumber"), Dim("discount", "CAST(ROUND(l_discount * 100) AS INT)"))
    return Cube(CubeSpec("retail", dims, (Measure("cents", CENTS), Measure("quantity", "CAST(l_quantity AS BIGINT)"))), _line())


def sparse() -> Cube:
    dims = (Dim("l_returnflag", "l_returnflag"), Dim("l_linestatus", "l_linestatus"), Dim("discount", "CAST(ROUND(l_discount * 100) AS INT)"), Dim("tax", "CAST(ROUND(l_tax * 100) AS INT)"), Dim("l_linenumber", "l_linenumber"), Dim("quantity", "CAST(l_quantity AS INT)"))
    return Cube(CubeSpec("sparse", dims, (Measure("cents", CENTS),)), _line())


def orders(where: str = "") -> Cube:
    dims = (Dim("c_mktsegment", "c_mktsegment"), Dim("o_orderpriority", "o_orderpriority"), Dim("o_orderstatus", "o_orderstatus"), Dim("order_year", "year(o_orderdate)"), Dim("c_nationkey", "c_nationkey"))
    return Cube(CubeSpec("orders", dims, (Measure("cents", "CAST(ROUND(o_totalprice * 100) AS BIGINT)"),)), f"SELECT * FROM {{orders}} JOIN {{customer}} ON o_custkey = c_custkey {where}")


def star() -> Cube:
    dims = (Dim("r_name", "r_name"), Dim("n_name", "n_name"), Dim("p_brand", "p_brand"), Dim("p_type", "p_type"))
    sql = "SELECT r_name, n_name, p_brand, p_type, l_quantity, l_extendedprice FROM {lineitem} JOIN {supplier} ON l_suppkey = s_suppkey JOIN {nation} ON s_nationkey = n_nationkey JOIN {region} ON n_regionkey = r_regionkey JOIN {part} ON l_partkey = p_partkey"
    return Cube(CubeSpec("star", dims, (Measure("quantity", "CAST(l_quantity AS BIGINT)"), Measure("cents", CENTS))), sql)


def events(where: str = "") -> Cube:
    dims = (Dim("event_type", "event_type"), Dim("event_hour", "hour(ts)"), Dim("user_group", "CAST(user_id % 100 AS INT)"), Dim("weekday", "dayofweek(ts)", "dayofweek(ts) + 1"))
    return Cube(CubeSpec("events", dims, (Measure("cents", "CAST(ROUND(value * 100) AS BIGINT)"),)), f"SELECT * FROM {{events}} {where}")


def json_events() -> Cube:
    dims = (Dim("event_type", "event_type"), Dim("k10", "CAST(floor(CAST(get_json_object(props, '$.k') AS INT) / 10) AS INT)", "CAST(floor(CAST(json_extract_string(props, '$.k') AS INT) / 10) AS INT)"), Dim("user_digit", "CAST(user_id % 10 AS INT)"))
    return Cube(CubeSpec("json", dims, (Measure("cents", "CAST(ROUND(value * 100) AS BIGINT)"),)), "SELECT * FROM {events}")


def docs(where: str = "") -> Cube:
    dims = (Dim("lang", "lang"), Dim("source", "source"), Dim("quality", "quality"), Dim("length_class", "CAST(least(4, length(CAST(n_chars AS STRING)) - 1) AS INT)", "CAST(least(4, length(CAST(n_chars AS VARCHAR)) - 1) AS INT)"))
    return Cube(CubeSpec("docs", dims, (Measure("chars", "n_chars"),)), f"SELECT * FROM {{documents}} LEFT JOIN {{labels}} USING (doc_id) {where}")


def conversations() -> Cube:
    dims = (Dim("role", "role"), Dim("turn", "turn"), Dim("length_class", "CAST(least(4, length(CAST(length(text) AS STRING)) - 1) AS INT)", "CAST(least(4, length(CAST(length(text) AS VARCHAR)) - 1) AS INT)"))
    return Cube(CubeSpec("conv", dims, (Measure("chars", "CAST(length(text) AS BIGINT)"),)), "SELECT * FROM {conversations}")


CUBES: dict[str, Callable[[], Cube]] = {"ex": example, "shop": shop, "retail": retail, "sparse": sparse, "orders": orders, "star": star, "events": events, "json": json_events, "docs": docs, "conv": conversations, "zipf": zipf, "weather": weather}
