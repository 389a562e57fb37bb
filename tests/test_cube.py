"""The worked example, the identities and the bounds, on small cubes against brute force."""

import itertools
import random
from functools import reduce

import numpy as np
import pytest
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cellcube import experiments
from cellcube.functions import measures
from cellcube.operators import baselines, evolve, maintain, query
from cellcube.plans import count, reach
from cellcube.plans.cells import classes_of, cover_classes, drill_edges, enumerate_cells, prefix_tree
from cellcube.plans.select import node_graph, select_cells, select_sweep
from cellcube.plans.spec import CubeSpec, Dim, Measure, dictionary, distinct_tuples, encode, render
from cellcube.registry import QUERIES
from cellcube.sources.fixtures import CUBES
from cellcube.sources.shared import cut
from cellcube.sources.store import BoundedStore, ClassStore

SPEC = CubeSpec("small", (Dim("a", "a"), Dim("b", "b"), Dim("c", "c")), (Measure("m", "m"),))
ROWS = [(i % 3, "xyz"[i % 2], None if i % 5 == 0 else i % 4, i) for i in range(14)]


def frame(spark, rows=ROWS):
    return spark.createDataFrame(rows, "a int, b string, c int, m bigint")


def brute_classes(rows):
    """{top cell: (tuples, rows, sum, min, max)} by enumeration."""
    tuples = {r[:3] for r in rows}
    out = {}
    for t in tuples:
        for mask in range(8):
            cell = tuple(v if mask >> i & 1 else "ALL" for i, v in enumerate(t))
            cover = {u for u in tuples if all(x == "ALL" or x == y for x, y in zip(cell, u))}
            top = tuple(next(iter({u[i] for u in cover})) if len({u[i] for u in cover}) == 1 else "ALL" for i in range(3))
            m = [r[3] for r in rows if r[:3] in cover]
            out[top] = (len(cover), len(m), sum(m), min(m), max(m))
    return out


def named(spark, classes, base, spec=SPEC):
    rows = render(classes, spec, dictionary(base, spec)).collect()
    back = lambda v, i: "ALL" if v == "*" else None if v == "∅" else v if i == 1 else int(v)
    return {tuple(back(r[d.name], i) for i, d in enumerate(spec.dims)): r for r in rows}


@pytest.fixture(scope="module")
def example(spark):
    c = CUBES["ex"]()
    return c, cut(distinct_tuples(c.base(spark, ""), c.spec)), c.base(spark, "")


def test_worked_example(spark, example):
    c, tuples, base = example
    cells = cut(enumerate_cells(tuples, c.spec))
    classes = cut(classes_of(cells, c.spec))
    assert (cells.count(), classes.count(), prefix_tree(classes, c.spec).count()) == (18, 6, 11)
    edges = cut(drill_edges(classes, cells, c.spec))
    assert edges.count() == 8
    sweep = {(r["cap"]): r["n"] for r in select_sweep(classes, edges, [1, 2, 3], 3).filter("kept").groupBy("cap").agg(F.count("*").alias("n")).collect()}
    assert sweep == {1: 6, 2: 4, 3: 4}
    selected = render(select_cells(classes, edges, 2, 3), c.spec, dictionary(base, c.spec)).collect()
    derived = {(r["store"], r["product"], r["season"]): (r["cost"], r["sum_price"]) for r in selected if not r["kept"]}
    assert derived == {("*", "*", "*"): (2, 27), ("*", "P1", "*"): (2, 15)}
    root = classes.filter("level = 0").first()["class_id"]
    kinds = {r["kind"]: r["count"] for r in edges.filter(F.col("parent_id") == root).groupBy("kind").count().collect()}
    assert kinds == {"tree": 3, "link": 3}


def test_any_and_node_readings(spark, example):
    c, tuples, _ = example
    cells = cut(enumerate_cells(tuples, c.spec))
    classes = cut(classes_of(cells, c.spec))
    loose = select_sweep(classes, drill_edges(classes, cells, c.spec, "any"), [1, 2, 3], 3).filter("kept").groupBy("cap").count()
    assert {r[0]: r[1] for r in loose.collect()} == {1: 6, 2: 4, 3: 3}
    nodes, edges = node_graph(classes, cells, cut(prefix_tree(classes, c.spec)), c.spec)
    assert select_cells(nodes, edges, 2, 3, "path_id").filter("kept").count() == 4


@pytest.mark.parametrize("how", ["cube", "by_level", "descend"])
def test_classes_match_enumeration(spark, how):
    base = frame(spark)
    got = named(spark, cover_classes(distinct_tuples(base, SPEC), SPEC, how), base)
    want = brute_classes(ROWS)
    assert {k: (r["n_tuples"], r["cnt"], r["sum_m"], r["min_m"], r["max_m"]) for k, r in got.items()} == want


@pytest.mark.parametrize("cap, drillable", [(1, "suffix"), (2, "suffix"), (2, "any"), (3, "any")])
def test_every_answer_is_exact_and_bounded(spark, cap, drillable):
    store = BoundedStore.build(frame(spark), SPEC, cap, drillable)
    assert measures.verify_store(store).count() == 0
    assert store.classes.filter(F.col("cost") > cap).count() == 0
    cells = enumerate_cells(store.tuples, SPEC)
    q = cut(cells.select(F.monotonically_increasing_id().alias("qid"), *[F.col(f"c{i}").alias(f"q{i}") for i in range(3)]))
    answers = {how: sorted(map(tuple, query.point_query(store, q, how).select("qid", "cnt", "sum_m", "cost").collect())) for how in ("sources", "plan", "search")}
    assert answers["sources"] == answers["plan"] == answers["search"]
    assert all(row[3] <= cap for row in answers["plan"])
    walked = sorted(map(tuple, query.point_query(store, q, "sources", "walk").select("qid", "cnt", "sum_m", "cost").collect()))
    assert walked == answers["sources"]


def test_cap_one_is_the_class_store_and_children_add_up(spark):
    full = ClassStore.build(frame(spark), SPEC)
    assert full.classes.filter("NOT kept OR cost <> 1").count() == 0
    assert measures.check_child_sums(full).count() == 0


def test_unknown_value_has_no_answer(spark):
    store = BoundedStore.build(frame(spark), SPEC, 2)
    q = spark.createDataFrame([(1, 99, None, None)], "qid bigint, q0 bigint, q1 bigint, q2 bigint")
    r = query.point_query(store, q).first()
    assert (r["found"], r["cost"], r["sum_m"]) == (False, 0, None)


def test_sources_partition_the_cover(spark):
    store = BoundedStore.build(frame(spark), SPEC, 3, "any")
    n = store.classes.select("class_id", "n_tuples")
    total = store.sources.join(n.toDF("source_id", "part"), "source_id").groupBy("class_id").agg(F.sum("part").alias("parts"))
    assert total.join(n, "class_id").filter("parts <> n_tuples").count() == 0


@pytest.mark.parametrize("drillable", ["suffix", "any"])
def test_updates_agree_with_a_rebuild(spark, drillable):
    base = frame(spark)
    more = frame(spark, [(r[0], r[1], r[2], 100 + r[3]) for r in ROWS[:5] + ROWS[:2]])
    store = BoundedStore.build(base, SPEC, 2, drillable)
    rebuilt = cover_classes(distinct_tuples(base.unionByName(more), SPEC), SPEC)
    want = sorted(map(tuple, rebuilt.join(store.classes.filter("kept").select("class_id"), "class_id").select("class_id", *SPEC.states).collect()))
    deltas = maintain.signed_deltas(SPEC, more)
    got = {how: maintain.batch_update(store, deltas, how) for how in ("feeds", "route")} | {"tuplewise": maintain.update_tuplewise(store, more)[0]}
    for classes in got.values():
        assert sorted(map(tuple, classes.filter("kept").select("class_id", *SPEC.states).collect())) == want


def test_insert_and_delete_agree_with_a_rebuild(spark):
    old, new = ROWS[:8], ROWS[8:] + [(7, "x", 2, 1), (0, "q", None, 5)]
    first = cut(cover_classes(distinct_tuples(frame(spark, old), SPEC), SPEC))
    cols = ["class_id", "n_tuples", "cnt", "sum_m", "min_m", "max_m"]
    rows = lambda df: sorted(map(tuple, df.select(cols).collect()))
    both = cut(cover_classes(distinct_tuples(frame(spark, old + new), SPEC), SPEC))
    assert rows(maintain.insert_classes(first, SPEC, frame(spark, new))) == rows(both)
    with pytest.raises(ValueError, match="evolve.insert"):
        maintain.insert_classes(BoundedStore.build(frame(spark, ROWS), SPEC, 3, "any").classes, SPEC, frame(spark, new))


#: Of every relation of a store, the columns that a rebuild gives too.
RELATIONS = {
    "classes": ["class_id", "mask", "n_tuples", "level", "last_dim", "cost", "kept", "plan_dim", "leaf", *SPEC.states], "any_edges": list(evolve.EDGE), "edges": list(evolve.EDGE),
    "sources": ["class_id", "source_id"], "feeds": ["src_id", "src_level", "dst_id", "dst_level"], "tuples": [*SPEC.keys, *SPEC.states], "words": ["dim", "code", "value"],
}


def same_store(x, y, parts=tuple(RELATIONS)):
    for part in parts:
        both = [sorted(map(repr, getattr(s, part).select(RELATIONS[part]).collect())) for s in (x, y)]
        assert both[0] == both[1], part


@pytest.mark.parametrize(("drillable", "cap", "at"), [("suffix", 2, 8), ("any", 3, 5), ("any", 1, 2)])
def test_a_bounded_store_after_insertion_and_deletion_equals_a_rebuilt_one(spark, drillable, cap, at):
    old, new = ROWS[:at], ROWS[at:] + [(7, "x", 2, 1), (0, "q", None, 5), (*ROWS[0][:3], 999)]
    first, whole = (BoundedStore.build(frame(spark, r), SPEC, cap, drillable) for r in (old, old + new))
    same_store(evolve.insert(first, frame(spark, new), dictionary(frame(spark, new), SPEC)), whole)
    same_store(evolve.delete(whole, frame(spark, new), frame(spark, old)), first, [p for p in RELATIONS if p != "words"])


@pytest.mark.parametrize("drillable", ["suffix", "any"])
def test_extremes_follow_changed_measures(spark, drillable):
    """Values that move inwards: the largest of each class halves."""
    base, after = frame(spark), frame(spark, [(*r[:3], r[3] // 2) for r in ROWS])
    store, want = BoundedStore.build(base, SPEC, 2, drillable), BoundedStore.build(after, SPEC, 2, drillable)
    got = evolve.refresh(store, distinct_tuples(after, SPEC))
    cols = ["class_id", "kept", *SPEC.states]
    assert sorted(map(repr, got.select(cols).collect())) == sorted(map(repr, want.classes.select(cols).collect()))


def test_range_queries_match_enumeration(spark):
    store = BoundedStore.build(frame(spark), SPEC, 2, "any")
    ranges = spark.createDataFrame([(1, 0, 0, 1), (1, 2, 1, 2), (2, 0, 2, 9), (3, 0, 50, 60)], "qid int, dim int, lo bigint, hi bigint")
    got = {r["qid"]: (r["cnt"], r["sum_m"]) for r in query.range_query(store, ranges, "total").collect()}
    inside = lambda f: (len(x := [r[3] for r in ROWS if f(r)]), sum(x))
    assert got == {1: inside(lambda r: r[0] <= 1 and r[2] is not None and 1 <= r[2] <= 2), 2: inside(lambda r: r[0] >= 2)}


@pytest.mark.parametrize("rows", [[], ROWS[:1], [ROWS[1]] * 4, [(1, "x", i, i) for i in range(5)]])
def test_edge_cases(spark, rows):
    base = frame(spark, rows)
    tuples = cut(distinct_tuples(base, SPEC))
    n = {how: cover_classes(tuples, SPEC, how).count() for how in ("cube", "by_level", "descend")}
    assert set(n.values()) == {len(brute_classes(rows))}
    if rows:
        assert measures.verify_store(BoundedStore.build(base, SPEC, 2)).count() == 0


def test_store_survives_writing(spark, tmp_path):
    store = BoundedStore.build(frame(spark), SPEC, 2)
    store.write(f"file://{tmp_path}/store")
    again = BoundedStore.read(spark, f"file://{tmp_path}/store")
    assert again.cap == 2 and again.spec == SPEC
    assert measures.verify_store(again).count() == 0


def test_greedy_views_never_pick_a_useless_view():
    sizes = {m: s for m, s in zip(range(8), (1, 4, 3, 10, 5, 12, 9, 20), strict=True)}
    chosen = baselines.greedy_views(sizes, 3, k=3)
    assert chosen[0] == (7, 0)
    gains = [g for _, g in chosen[1:]]
    assert gains == sorted(gains, reverse=True) and all(g > 0 for g in gains)
    best = max(itertools.chain(range(7)), key=lambda v: sum(sizes[7] - sizes[v] for m in range(8) if v & m == m))
    assert chosen[1][0] == best


def test_plans_have_no_cartesian_product(spark):
    tuples = cut(distinct_tuples(frame(spark), SPEC))
    plan = enumerate_cells(tuples, SPEC)._jdf.queryExecution().executedPlan().toString()
    assert "CartesianProduct" not in plan and "HashAggregate" in plan and "SortAggregate" not in plan


def test_experiments_and_the_sparse_cube_take_all_of_lineitem(spark):
    sf = "/root/testdata/sf0.001"
    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    for cube in (experiments.cube_of("zipf"), experiments.cube_of("weather"), CUBES["sparse"]()):
        assert cube.base(spark, sf).count() == n
    cube = experiments.cube_of("weather")
    want = cover_classes(distinct_tuples(cube.base(spark, sf), cube.spec), cube.spec).count()
    got = QUERIES["exp_cap_storage_suffix_weather"](spark, sf).collect()
    assert {r["n_classes"] for r in got} == {want} and {r["cap"] for r in got} == set(range(1, 11))


def test_maintenance_inserts_held_out_rows_in_growing_batches(spark):
    sf = "/root/testdata/sf0.001"
    got = experiments.maintenance(spark, sf, "zipf", limit=600, parts=(10, 2)).collect()
    for name in ("class_store", "bounded"):
        rows = sorted((r for r in got if r["store"] == name), key=lambda r: r["n_new"])
        assert [(r["n_base"], r["n_new"]) for r in rows] == [(400, 40), (400, 200)]
        assert 0 < rows[0]["n_added"] <= rows[0]["touched"] <= rows[0]["kept"] and rows[0]["touched"] < rows[1]["touched"]
        for r in rows:
            cube = experiments.cube_of("zipf", 400 + r["n_new"])
            classes = cover_classes(distinct_tuples(cube.base(spark, sf), cube.spec), cube.spec).count()
            assert r["n_classes"] == classes and (r["kept"] == classes) == (name == "class_store")


def test_maintenance_is_counted_without_stores(spark, monkeypatch):
    """By brute force, also where a batch repeats old tuples, dimensions are fixed or there is no old tuple."""
    r = random.Random(5)
    monkeypatch.setattr(count, "TASK_TUPLES", 15)

    def classes(tuples):
        """{top cell: cover}, {class: cost at cap 2}"""
        covers = {}
        for t in tuples:
            for mask in range(16):
                cell = tuple(v if mask >> i & 1 else None for i, v in enumerate(t))
                cover = frozenset(u for u in tuples if all(x is None or x == y for x, y in zip(cell, u)))
                covers[tuple(t[i] if len({u[i] for u in cover}) == 1 else None for i in range(4))] = cover
        cost = {}
        for top in sorted(covers, key=lambda c: c.count(None)):
            cover, sums = covers[top], []
            for i in range(4):
                if top[i] is None:
                    kids = [frozenset(u for u in cover if u[i] == v) for v in {u[i] for u in cover}]
                    sums.append(sum(next(cost[c] for c in cost if covers[c] == k) for k in kids))
            cost[top] = min(sums) if sums and min(sums) <= 2 else 1
            covers[top, "kept"] = not sums or min(sums) > 2
        return {c: v for c, v in covers.items() if len(c) == 4}, {c for c in cost if covers[c, "kept"]}

    row = lambda: (r.randrange(2), r.randrange(3), r.randrange(4), r.randrange(3))
    old = {row() for _ in range(15)}
    cases = [(old, [row() for _ in range(12)]), ({(0, *t[1:]) for t in old}, [(1, 1, 1, 1), (0, 2, 3, 2)]), (set(), [row() for _ in range(9)]), (old, list(old)[:4]), ({(1, 1, 1, 1)}, [(1, 1, 1, 2)])]
    for before, batch in cases:
        ends = [len(batch) // 2, len(batch)]
        firsts = {t: next((b for b, e in enumerate(ends) if t in batch[:e]), 2) for t in {*before, *batch}}
        packed = [(sum(v << 2 * i for i, v in enumerate(t)), int(t in before), f) for t, f in firsts.items()]
        got = {(g["batch"], g["cap"]): g for g in count.growth(cut(spark.createDataFrame(packed, "tuple bigint, old int, first int")), [0, 2, 4, 6, 8], [1, 2], 2)}
        was, _ = classes(before)
        for b, end in enumerate(ends):
            now, kept = classes({*before, *batch[:end]})
            cells = {tuple(v if m >> i & 1 else None for i, v in enumerate(t)) for t in batch[:end] for m in range(16)}
            for cap, held in ((1, set(now)), (2, kept)):
                want = {"batch": b, "cap": cap, "n_temporary": len(cells), "n_classes": len(now), "kept": len(held), "n_added": len(held - set(was)), "touched": sum(bool(now[c] & set(batch[:end])) for c in held)}
                assert got[b, cap] == want


def test_maintenance_is_counted_as_inserts_into_stores_give_it(spark, monkeypatch):
    sf = "/root/testdata/sf0.001"
    rows = lambda df: sorted(map(tuple, df.select("store", "n_base", "n_new", "n_temporary", "n_classes", "kept", "n_added", "touched").collect()))
    want = rows(experiments.maintenance_of_relations(spark, sf, "weather", limit=300, parts=(2,)))
    assert len(want) == 2
    monkeypatch.setattr(evolve, "insert", None)
    assert rows(experiments.maintenance(spark, sf, "weather", limit=300, parts=(2,))) == want


def test_costs_of_cells_are_found_without_a_store(spark, monkeypatch):
    r = random.Random(6)
    spec = CubeSpec("odd", tuple(Dim(x, x) for x in "abcd"), ())
    row = lambda: (r.choice([None, -3, 0, 1]), r.choice([5, 5, 900]), r.randrange(6), r.choice([None, 7]))
    base = cut(spark.createDataFrame([row() for _ in range(40)], "a int, b bigint, c int, d int"))
    tuples, starts = count.pack(base, spec)
    lows = count.ranges(encode(base, spec), spec)[1]
    monkeypatch.setattr(reach, "CHUNK", 7)
    for cap in (1, 2, 3):
        store = BoundedStore.build(base, spec, cap, "any", feeds=False)
        cells = cut(enumerate_cells(store.tuples, spec))
        want = {tuple(x[:4]): x[4] for x in cells.join(store.classes.select("class_id", "cost"), "class_id").select("c0", "c1", "c2", "c3", "cost").collect()}
        packed = {c: (sum(1 << d for d, v in enumerate(c) if v is not None), sum(reach.span(v, v, lows[d], 10)[0] << starts[d] for d, v in enumerate(c) if v is not None)) for c in want}
        empty = (1 << 2, 7 << starts[2])
        got = reach.costs(tuples, starts, cap, {*packed.values(), empty})
        assert got == {packed[c]: v for c, v in want.items()} and len(got) > 50
    inside = lambda c, lo, hi: c[0] is not None and c[2] is not None and c[1] is c[3] is None and -3 <= c[0] <= 0 and lo <= c[2] <= hi
    queries = [{0: reach.span(-3, 0, lows[0], 9), 2: reach.span(lo, hi, lows[2], 9)} for lo, hi in ((1, 3), (2, 5))]
    met, matched = reach.ranges_met(tuples, starts, queries)
    assert met == {packed[c]: n for c in want if (n := inside(c, 1, 3) + inside(c, 2, 5))} and matched == 2


def test_query_costs_equal_those_of_a_store(spark, monkeypatch):
    sf = "/root/testdata/sf0.001"
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = rows(experiments.point_cost_of_store(spark, sf, "zipf", 300, n=150)), rows(experiments.range_cost_of_store(spark, sf, "weather", 300, n=150))
    monkeypatch.setattr(experiments, "built", None)
    assert (rows(experiments.point_cost(spark, sf, "zipf", 300, n=150)), rows(experiments.range_cost(spark, sf, "weather", 300, n=150))) == want
    assert {c for c, _ in want[0]} == {0, 1, 2} and want[1][0][2] > want[1][0][1] > 0


def test_a_row_is_found_at_its_place_without_a_sort_of_all(spark):
    r = random.Random(3)
    keys = [(r.choice([None, -5, 0, 10**9 + r.randrange(40_000)]), r.choice([None, 1, 2])) for _ in range(30_000)]
    df = cut(spark.createDataFrame(keys, "a bigint, b bigint"))
    inner = sorted(keys, key=lambda k: tuple((x is not None, x or 0) for x in k))
    for at in (0, 7_000, 14_999, 20_000, 29_999):
        assert experiments._at_rank(df, ["a", "b"], at) == (inner[at], inner.index(inner[at]))


@pytest.mark.parametrize("name", ["classes_ex", "cells_full_cube_ex"])
def test_the_example_queries_read_a_given_table(spark, name):
    sf = "/root/testdata/sf0.001"
    got = QUERIES[name](spark, sf).collect()
    n = spark.read.parquet(f"{sf}/lineitem.parquet").count()
    assert [r["cnt"] for r in got if (r["store"], r["product"], r["season"]) == ("*", "*", "*")] == [n]
    assert len({tuple(r)[:3] for r in got}) == len(got) > 200


@pytest.mark.parametrize("drillable", ["suffix", "any"])
def test_sweeps_are_counted_without_cells_and_edges(spark, monkeypatch, drillable):
    r = random.Random(4)
    spec = CubeSpec("odd", tuple(Dim(x, x) for x in "abcde"), ())
    row = lambda: (r.choice([None, -3, 0, 1]), r.choice([5, 5, 5, 900]), r.randrange(6), r.choice([None, 7]), r.randrange(3))
    schema = "a int, b bigint, c int, d int, e int"
    fits = {"many": [row() for _ in range(150)], "one dimension fixed": [(*row()[:3], 4, 1) for _ in range(40)], "none": [], "equal": [row()] * 3, "few": [row() for _ in range(5)]}
    bases = {k: cut(spark.createDataFrame(v, schema)) for k, v in fits.items()}
    caps = (1, 2, 3, 7)
    rows = lambda df: sorted(map(tuple, df.collect()))
    want = {k: rows(experiments.sweep_of_relations(b, spec, caps, drillable)) for k, b in bases.items()}
    assert len(want["many"]) == 4 and want["none"] == []
    monkeypatch.setattr(count, "TASK_TUPLES", 20)
    monkeypatch.setattr(experiments, "enumerate_cells", None)
    assert {k: rows(experiments.sweep_of(b, spec, caps, drillable)) for k, b in bases.items()} == want


def test_dimensions_without_small_codes_are_swept_from_relations(spark):
    wide = [(i << 60, i % 3, f"x{i % 4}") for i in range(-7, 8)]
    base = spark.createDataFrame(wide, "a bigint, b int, c string")
    spec = CubeSpec("wide", (Dim("a", "a"), Dim("b", "b"), Dim("c", "c")), ())
    assert count.pack(base, spec) is None
    assert sorted(map(tuple, experiments.sweep_of(base, spec, (1, 2), "any").collect())) == sorted(map(tuple, experiments.sweep_of_relations(base, spec, (1, 2), "any").collect()))


def test_sizes_of_rows_are_swept_together_without_sorting_the_rows(spark, monkeypatch):
    sf = "/root/testdata/sf0.001"
    rows = lambda df: sorted((r["n_rows"], *(r[c] for c in ("cap", "n_classes", "kept", "total_cost", "max_cost"))) for r in df.collect())
    sizes = (0, 1, 90, 300, 90)
    want = rows(reduce(DataFrame.unionByName, [experiments.cap_storage(spark, sf, "zipf", n, "any", (1, 2, 3)).withColumn("n_rows", F.lit(n)) for n in sizes]))
    assert len(want) == 12

    def limited(data, limit=None, offset=0, plain=experiments.cube_of):
        assert limit is None
        return plain(data)

    monkeypatch.setattr(experiments, "cube_of", limited)
    monkeypatch.setattr(count, "TASK_TUPLES", 50)
    assert rows(experiments.rows_storage(spark, sf, sizes)) == want


def test_keys_and_rows_are_sorted_alike_whether_or_not_they_fit_in_a_number():
    r = random.Random(6)
    for keys in ([], [3], [r.randrange(50) for _ in range(200)], [r.randrange(1 << 62) for _ in range(200)], [r.randrange(-9, 9) << 58 for _ in range(50)]):
        keys = np.array(keys, np.int64)
        got, rows = count._sorted(keys, keys ^ 1)
        assert got.tolist() == sorted(keys.tolist()) and rows.tolist() == (got ^ 1).tolist()
