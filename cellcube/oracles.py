"""DuckDB SQL for the cube queries, generated without any code of the Spark path but the fixtures' dimension expressions."""

from __future__ import annotations

import re

from .sources.fixtures import Cube


def base(cube: Cube) -> str:
    sql = re.sub(r"\{(\w+)\}", r"\1", cube.duck_sql or cube.sql)
    dims = [f"COALESCE(CAST({d.duck or d.expr} AS VARCHAR), '∅') AS d{i}" for i, d in enumerate(cube.spec.dims)]
    measures = [f"{m.duck or m.expr} AS m_{m.name}" for m in cube.spec.measures]
    return f"SELECT {', '.join(dims + measures)} FROM ({sql})"


def _states(cube: Cube) -> list[str]:
    return ["cnt"] + [f"{a}_{m.name}" for m in cube.spec.measures for a in ("sum", "min", "max")]


def _fold(cube: Cube) -> str:
    out = ["CAST(SUM(cnt) AS BIGINT) AS cnt"]
    for m in cube.spec.measures:
        out += [f"CAST(SUM(sum_{m.name}) AS BIGINT) AS sum_{m.name}", f"MIN(min_{m.name}) AS min_{m.name}", f"MAX(max_{m.name}) AS max_{m.name}"]
    return ", ".join(out)


def tuples(cube: Cube, rows: str | None = None) -> str:
    n = cube.spec.depth
    keys = ", ".join(f"d{i}" for i in range(n))
    aggs = ["COUNT(*) AS cnt"]
    for m in cube.spec.measures:
        aggs += [f"CAST(SUM(m_{m.name}) AS BIGINT) AS sum_{m.name}", f"MIN(m_{m.name}) AS min_{m.name}", f"MAX(m_{m.name}) AS max_{m.name}"]
    return f"SELECT {keys}, {', '.join(aggs)} FROM ({rows or base(cube)}) GROUP BY {keys}"


def ctes(cube: Cube, rows: str | None = None) -> str:
    """b (tuples), c (cells with top cells) and cls (classes), to be followed by a SELECT."""
    n = cube.spec.depth
    keys = ", ".join(f"d{i}" for i in range(n))
    tops = ", ".join(f"CASE WHEN MIN(e{i}) = MAX(e{i}) THEN MIN(e{i}) END AS t{i}" for i in range(n))
    ck = "concat_ws('|', " + ", ".join(f"COALESCE(t{i}, '*')" for i in range(n)) + ")"
    level = " + ".join(f"(t{i} IS NOT NULL)::INT" for i in range(n))
    return (
        f"WITH b AS MATERIALIZED ({tuples(cube, rows)}), "
        f"c0 AS MATERIALIZED (SELECT {keys}, COUNT(*) AS n_tuples, {_fold(cube)}, {tops} FROM (SELECT *, {', '.join(f'd{i} AS e{i}' for i in range(n))} FROM b) GROUP BY CUBE({keys}) HAVING COUNT(*) > 0), "
        f"c AS MATERIALIZED (SELECT *, {ck} AS ck FROM c0), "
        f"cls AS MATERIALIZED (SELECT DISTINCT ck AS k, {level} AS level, {', '.join(f't{i}' for i in range(n))}, n_tuples, {', '.join(_states(cube))} FROM c)"
    )


def _named(cube: Cube, prefix: str) -> str:
    return ", ".join(f"COALESCE({prefix}{i}, '*') AS {d.name}" for i, d in enumerate(cube.spec.dims))


def cells(cube: Cube) -> str:
    return f"{ctes(cube)} SELECT {_named(cube, 'd')}, n_tuples, {', '.join(_states(cube))} FROM c"


def classes(cube: Cube, rows: str | None = None) -> str:
    return f"{ctes(cube, rows)} SELECT {_named(cube, 't')}, n_tuples, {', '.join(_states(cube))} FROM cls"


def edge_cte(cube: Cube, drillable: str) -> str:
    n, parts = cube.spec.depth, []
    for i in range(n):
        pk = "concat_ws('|', " + ", ".join("'*'" if j == i else f"COALESCE(d{j}, '*')" for j in range(n)) + ")"
        later = "".join(f" AND d{j} IS NULL" for j in range(i + 1, n)) if drillable == "suffix" else ""
        parts.append(f"SELECT {pk} AS pk, {i} AS dim, d{i} AS label, ck FROM c WHERE d{i} IS NOT NULL{later}")
    return f"edge AS MATERIALIZED (SELECT e.*, p.level AS plevel FROM ({' UNION ALL '.join(parts)}) e JOIN cls p ON e.pk = p.k)"


def edges(cube: Cube, drillable: str) -> str:
    n = cube.spec.depth
    earlier = " OR ".join(f"(x.t{i} IS NOT NULL AND p.t{i} IS NULL AND {i} < e.dim)" for i in range(n))
    return f"{ctes(cube)}, {edge_cte(cube, drillable)} SELECT e.pk AS parent, e.dim AS dim, e.label AS label, e.ck AS child, CASE WHEN {earlier} THEN 'link' ELSE 'tree' END AS kind FROM edge e JOIN cls p ON e.pk = p.k JOIN cls x ON e.ck = x.k"


def _levels(cube: Cube, cap: int | None, tag: str = "") -> list[str]:
    """One CTE per level, finest first, each reading all finer ones, and their union ``sel``; names end in ``tag``."""
    n = cube.spec.depth
    out = [f"lv{n}{tag} AS (SELECT k, level, CAST(1 AS BIGINT) AS cost, TRUE AS kept, CAST(NULL AS INTEGER) AS plan_dim, TRUE AS leaf FROM cls WHERE level = {n})"]
    over = f"b.c > {cap}" if cap is not None else "FALSE"
    for lv in range(n - 1, -1, -1):
        finer = " UNION ALL ".join(f"SELECT k, cost FROM lv{j}{tag}" for j in range(lv + 1, n + 1))
        sums = f"SELECT pk, dim, CAST(SUM(cost) AS BIGINT) AS c FROM edge JOIN ({finer}) f ON edge.ck = f.k WHERE plevel = {lv} GROUP BY pk, dim"
        best = f"SELECT pk, MIN(c) AS c, CAST(arg_min(dim, c * 100 + dim) AS INTEGER) AS dim FROM ({sums}) GROUP BY pk"
        choice = f"CASE WHEN b.c IS NULL OR {over} THEN 1 ELSE b.c END AS cost, b.c IS NULL OR {over} AS kept, b.dim AS plan_dim, b.c IS NULL AS leaf"
        out.append(f"lv{lv}{tag} AS MATERIALIZED (SELECT cls.k, level, {choice} FROM cls LEFT JOIN ({best}) b ON cls.k = b.pk WHERE level = {lv})")
    out.append(f"sel{tag} AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT * FROM lv{j}{tag}" for j in range(n + 1)) + ")")
    return out


def selection_ctes(cube: Cube, cap: int | None, drillable: str) -> str:
    return ", ".join([ctes(cube), edge_cte(cube, drillable), *_levels(cube, cap)])


def selection(cube: Cube, cap: int | None, drillable: str) -> str:
    return f"{selection_ctes(cube, cap, drillable)} SELECT {_named(cube, 't')}, s.cost AS cost, s.kept AS kept, COALESCE(s.plan_dim, -1) AS plan_dim FROM cls JOIN sel s ON cls.k = s.k"


def sweep(cube: Cube, caps: list[int], drillable: str) -> str:
    """All caps over one cube and one set of edges."""
    shared = [ctes(cube), edge_cte(cube, drillable), *(x for cap in caps for x in _levels(cube, cap, f"_{cap}"))]
    counts = "COUNT(*) AS n_classes, COUNT(*) FILTER (WHERE kept) AS kept, CAST(SUM(cost) AS BIGINT) AS total_cost, MAX(cost) AS max_cost"
    return f"{', '.join(shared)} {' UNION ALL '.join(f'SELECT {cap} AS cap, {counts} FROM sel_{cap}' for cap in caps)}"


def sources_ctes(cube: Cube, cap: int, drillable: str) -> str:
    n = cube.spec.depth
    out = [selection_ctes(cube, cap, drillable), f"so{n} AS MATERIALIZED (SELECT k, k AS src FROM sel WHERE level = {n})"]
    for lv in range(n - 1, -1, -1):
        finer = " UNION ALL ".join(f"SELECT * FROM so{j}" for j in range(lv + 1, n + 1))
        out.append(f"so{lv} AS MATERIALIZED (SELECT k, k AS src FROM sel WHERE level = {lv} AND kept UNION ALL SELECT s.k, f.src FROM sel s JOIN edge e ON e.pk = s.k AND e.dim = s.plan_dim JOIN ({finer}) f ON f.k = e.ck WHERE s.level = {lv} AND NOT s.kept)")
    out.append("src AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT * FROM so{j}" for j in range(n + 1)) + ")")
    return ", ".join(out)


def sources(cube: Cube, cap: int, drillable: str) -> str:
    return f"{sources_ctes(cube, cap, drillable)} SELECT k AS class_key, src AS source_key FROM src"


def feeds(cube: Cube, cap: int) -> str:
    """Feeds under the suffix reading: planned steps of kept classes that drill, cheapest open dimension of leaves."""
    open_steps = edge_cte(cube, "any").replace("edge AS", "open AS", 1)
    leaf = "SELECT pk, CAST(arg_min(dim, c * 100 + dim) AS INTEGER) AS dim FROM (SELECT o.pk, o.dim, SUM(x.cost) AS c FROM open o JOIN sel p ON o.pk = p.k AND p.leaf JOIN sel x ON o.ck = x.k GROUP BY o.pk, o.dim) GROUP BY pk"
    steps = f"SELECT e.pk, e.ck FROM edge e JOIN sel p ON e.pk = p.k AND p.kept AND NOT p.leaf AND e.dim = p.plan_dim UNION ALL SELECT o.pk, o.ck FROM open o JOIN ({leaf}) l ON o.pk = l.pk AND o.dim = l.dim"
    return f"{sources_ctes(cube, cap, 'suffix')}, {open_steps} SELECT src.src AS src, st.pk AS dst FROM ({steps}) st JOIN src ON src.k = st.ck"
