"""Queries of the library by name, each with its DuckDB oracle where SQL can say it."""

from __future__ import annotations

from collections.abc import Callable
from functools import partial

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import experiments, oracles
from .functions import measures
from .operators import baselines, evolve, maintain, query, relational
from .operators.router import CubeRouter
from .plans.cells import classes_of, cover_classes, drill_edges, enumerate_cells, prefix_tree
from .plans.select import fill_values, initial_cost, node_graph, select_cells, select_sweep
from .plans.spec import CubeSpec, code, dictionary, distinct_tuples, key_of, merge, render
from .sources import workloads
from .sources.fixtures import CUBES, Cube, weather, zipf
from .sources.shared import cut
from .sources.store import BoundedStore
from .streaming.maintain import StreamedClasses, collected, sessions, table_stream, windowed_counts

Query = Callable[[SparkSession, str], DataFrame]
_made: dict[tuple, object] = {}


def _once(spark: SparkSession, key: tuple, make: Callable[[], object]) -> object:
    """Structures that several queries of one session start from are built once."""
    key = (spark.sparkContext.applicationId, *key)
    if key not in _made:
        _made[key] = make()
    return _made[key]


class Parts:
    """The relations of one fixture, made when first asked for."""

    def __init__(self, spark: SparkSession, sf_dir: str, cube: Cube, tag: str):
        self.spark, self.dir, self.cube, self.spec, self.tag = spark, sf_dir, cube, cube.spec, tag

    def _get(self, name: str, make: Callable[[], object]):
        return _once(self.spark, (self.dir, self.tag, name), make)

    @property
    def base(self) -> DataFrame:
        return self.cube.base(self.spark, self.dir)

    @property
    def tuples(self) -> DataFrame:
        return self._get("tuples", lambda: cut(distinct_tuples(self.base, self.spec), "tuples"))

    @property
    def words(self) -> DataFrame:
        return self._get("words", lambda: cut(dictionary(self.base, self.spec), "words"))

    @property
    def cells(self) -> DataFrame:
        return self._get("cells", lambda: cut(enumerate_cells(self.tuples, self.spec), "cells"))

    @property
    def classes(self) -> DataFrame:
        return self._get("classes", lambda: cut(classes_of(self.cells, self.spec), "classes"))

    def edges(self, drillable: str) -> DataFrame:
        return self._get(f"edges_{drillable}", lambda: cut(drill_edges(self.classes, self.cells, self.spec, drillable), "edges"))

    def store(self, cap: int, drillable: str = "suffix") -> BoundedStore:
        return self._get(f"store_{cap}_{drillable}", lambda: BoundedStore.from_tuples(self.tuples, self.words, self.spec, cap, drillable))

    def named(self, df: DataFrame, prefix: str = "t") -> DataFrame:
        return render(df, self.spec, self.words, prefix)

    @property
    def keyed(self) -> DataFrame:
        """class_id and the class as text, as the oracles write it."""
        return self._get("keyed", lambda: cut(self.named(self.classes).select("class_id", F.concat_ws("|", *[d.name for d in self.spec.dims]).alias("key")), "keyed"))


def parts(spark: SparkSession, sf_dir: str, name: str) -> Parts:
    return Parts(spark, sf_dir, CUBES[name](), name)


QUERIES: dict[str, Query] = {}
ORACLE_SQL: dict[str, str] = {}


def _add(name: str, run: Query, oracle: str | None = None) -> None:
    QUERIES[name] = run
    if oracle:
        ORACLE_SQL[name] = oracle


def _dims(spec: CubeSpec) -> list[str]:
    return [d.name for d in spec.dims]


# -- structure ---------------------------------------------------------------
def _cells(name, spark, sf, how="cube"):
    p = parts(spark, sf, name)
    return p.named(enumerate_cells(p.tuples, p.spec, how), "c").select(*_dims(p.spec), "n_tuples", *p.spec.states)


def _classes(name, spark, sf, how="cube"):
    p = parts(spark, sf, name)
    return p.named(cover_classes(p.tuples, p.spec, how)).select(*_dims(p.spec), "n_tuples", *p.spec.states)


def _structure_first(name, spark, sf):
    """Classes without measures first; values of the kept ones from the base afterwards."""
    p = parts(spark, sf, name)
    bare = CubeSpec(p.spec.name, p.spec.dims, ())
    shape = cut(classes_of(enumerate_cells(p.tuples.select(*p.spec.keys, "cnt"), bare), bare).drop("cnt"), "shape")
    kept = select_cells(shape, p.edges("suffix"), 2, p.spec.depth)
    filled = fill_values(kept.select(*kept.columns, *[F.lit(None).cast("bigint").alias(s) for s in p.spec.states]), p.spec, p.tuples)
    return p.named(filled.filter("kept")).select(*_dims(p.spec), *p.spec.states)


def _edges(name, drillable, spark, sf):
    p = parts(spark, sf, name)
    e = p.edges(drillable)
    word = p.words.toDF("dim", "label", "value")
    text = F.when(F.col("label") == -(1 << 63), "∅").otherwise(F.coalesce("value", F.col("label").cast("string")))
    return e.join(word, ["dim", "label"], "left").join(p.keyed.toDF("parent_id", "parent"), "parent_id").join(p.keyed.toDF("child_id", "child"), "child_id").select("parent", "dim", text.alias("label"), "child", "kind")


def _prefixes(name, spark, sf):
    p = parts(spark, sf, name)
    return p.named(prefix_tree(p.classes, p.spec), "p").select(*_dims(p.spec), "depth")


def _prefix_sql(cube: Cube) -> str:
    n = cube.spec.depth
    cut_ = " UNION ".join("SELECT " + ", ".join(f"t{i} AS p{i}" if i <= at else f"NULL AS p{i}" for i in range(n)) + " FROM cls" for at in range(-1, n))
    depth = " + ".join(f"(p{i} IS NOT NULL)::INT" for i in range(n))
    return f"{oracles.ctes(cube)} SELECT {', '.join(f"COALESCE(p{i}, '*') AS {d.name}" for i, d in enumerate(cube.spec.dims))}, {depth} AS depth FROM (SELECT DISTINCT * FROM ({cut_}))"


# -- selection ---------------------------------------------------------------
def _initial(name, drillable, spark, sf):
    p = parts(spark, sf, name)
    return p.named(p.classes.join(initial_cost(p.classes, p.edges(drillable), p.spec.depth), "class_id")).select(*_dims(p.spec), "cost")


def _tuple_cost(name, spark, sf):
    p = parts(spark, sf, name)
    return p.named(p.classes.join(initial_cost(p.classes, p.edges("any"), p.spec.depth, "tuples"), "class_id")).select(*_dims(p.spec), "cost")


def _select(name, cap, drillable, spark, sf):
    p = parts(spark, sf, name)
    return p.named(select_cells(p.classes, p.edges(drillable), cap, p.spec.depth)).select(*_dims(p.spec), "cost", "kept", F.coalesce("plan_dim", F.lit(-1)).alias("plan_dim"))


def _select_node(name, cap, spark, sf):
    """The literal reading over prefix nodes; its kept classes are those of the suffix reading."""
    p = parts(spark, sf, name)
    nodes, edges = node_graph(p.classes, p.cells, cut(prefix_tree(p.classes, p.spec)), p.spec)
    kept = select_cells(nodes, edges, cap, p.spec.depth, "path_id").filter("kept AND class_id IS NOT NULL").select("class_id")
    return p.named(p.classes.join(kept, "class_id")).select(*_dims(p.spec))


def _sweep(name, caps, drillable, spark, sf):
    p = parts(spark, sf, name)
    s = select_sweep(p.classes.select("class_id", "level"), p.edges(drillable), caps, p.spec.depth)
    return s.groupBy("cap").agg(F.count("*").alias("n_classes"), F.count_if("kept").alias("kept"), F.sum("cost").alias("total_cost"), F.max("cost").alias("max_cost"))


def _sources(name, spark, sf):
    p = parts(spark, sf, name)
    return p.store(2).sources.join(p.keyed.toDF("class_id", "class_key"), "class_id").join(p.keyed.toDF("source_id", "source_key"), "source_id").select("class_key", "source_key")


def _feeds(name, spark, sf):
    p = parts(spark, sf, name)
    return p.store(2).feeds.join(p.keyed.toDF("src_id", "src"), "src_id").join(p.keyed.toDF("dst_id", "dst"), "dst_id").select("src", "dst")


# -- queries -----------------------------------------------------------------
def _every_cell(p: Parts) -> DataFrame:
    """All cells of the cube as point queries."""
    cells = p.cells.select(key_of("mask", [f"c{i}" for i in range(p.spec.depth)]).alias("qid"), *[F.col(f"c{i}").alias(f"q{i}") for i in range(p.spec.depth)])
    return cells


def _points(name, cap, drillable, how, locate, spark, sf):
    p = parts(spark, sf, name)
    q = _every_cell(p)
    got = query.point_query(p.store(cap, drillable), q, how, locate)
    return p.named(q.join(got, "qid"), "q").select(*_dims(p.spec), *p.spec.states)


def _bounded_cost(name, cap, drillable, spark, sf):
    """Histogram of the values read by the point query of every cell; the largest is the cap at most."""
    p = parts(spark, sf, name)
    return measures.query_cost(query.point_query(p.store(cap, drillable), _every_cell(p)))


def _cost_sql(cube: Cube, cap: int, drillable: str) -> str:
    return f"{oracles.selection_ctes(cube, cap, drillable)} SELECT s.cost AS cost, COUNT(*) AS n FROM c JOIN sel s ON c.ck = s.k GROUP BY s.cost"


#: Qid, dimension, lowest and highest value of range queries on the retail cube (years and line numbers).
RANGES = [(q, d, lo, hi) for q in range(12) for d, lo, hi in ((2, 1995 + q % 4, 1996 + q % 5), (3, 1 + q % 3, 2 + q % 5))] + [(12, 4, 2, 5), (13, 2, 1990, 1991)]


def _ranges(result, spark, sf):
    p = parts(spark, sf, "retail")
    r = spark.createDataFrame(RANGES, "qid int, dim int, lo bigint, hi bigint")
    got = query.range_query(p.store(2, "any"), r, result)
    if result == "total":
        return got.select("qid", "n_cells", *maintain.additive(p.spec))
    return p.named(got, "q").select("qid", *_dims(p.spec), *p.spec.states)


def _range_sql(result: str) -> str:
    cube = CUBES["retail"]()
    values = ", ".join(f"({q}, {d}, {lo}, {hi})" for q, d, lo, hi in RANGES)
    inside = " AND ".join(f"(lo{d} IS NULL OR CAST(d{d} AS BIGINT) BETWEEN lo{d} AND hi{d})" for d in (2, 3, 4))
    ends = ", ".join(f"MAX(CASE WHEN dim = {d} THEN lo END) AS lo{d}, MAX(CASE WHEN dim = {d} THEN hi END) AS hi{d}" for d in (2, 3, 4))
    key = ["'*'", "'*'"] + [f"CASE WHEN lo{d} IS NULL THEN '*' ELSE d{d} END" for d in (2, 3, 4)]
    cells = f"SELECT qid, {', '.join(f'{k} AS {d.name}' for k, d in zip(key, cube.spec.dims))}, {oracles._fold(cube)} FROM ({oracles.tuples(cube)}) JOIN w ON {inside} GROUP BY ALL"
    head = f"WITH w AS (SELECT qid, {ends} FROM (VALUES {values}) AS r(qid, dim, lo, hi) GROUP BY qid)"
    if result == "cells":
        return f"{head} {cells}"
    return f"{head} SELECT qid, COUNT(*) AS n_cells, CAST(SUM(cnt) AS BIGINT) AS cnt, CAST(SUM(sum_cents) AS BIGINT) AS sum_cents, CAST(SUM(sum_quantity) AS BIGINT) AS sum_quantity FROM ({cells}) GROUP BY qid"


# -- maintenance on events: rows with event_id % 10 = 0 change ------------------
NEW, OLD = "WHERE event_id % 10 = 0", "WHERE event_id % 10 <> 0"


def _events(where: str) -> Cube:
    from .sources.fixtures import events

    return events(where)


#: For each cube the rows that come later, and the others.
LATER = {"events": ("WHERE event_id % 10 = 0", "WHERE event_id % 10 <> 0"), "orders": ("WHERE o_orderkey % 20 = 0", "WHERE o_orderkey % 20 <> 0"), "docs": ("WHERE doc_id % 10 = 0", "WHERE doc_id % 10 <> 0")}


def _newer(name: str) -> Cube:
    return CUBES[name](LATER[name][0])


def _older(name: str) -> Cube:
    return CUBES[name](LATER[name][1])


def _start(spark, sf) -> Parts:
    return Parts(spark, sf, _events(OLD), "events_start")


def _known_rows(spark, sf, p: Parts) -> DataFrame:
    """New rows whose dimension tuple exists already: pure measure changes."""
    rows, spec = _events(NEW).base(spark, sf), p.spec
    coded = rows.select("*", *[F.expr(d.expr).alias(f"_{i}") for i, d in enumerate(spec.dims)])
    keyed = coded.select(*rows.columns, *[code(F.col(f"_{i}"), coded.schema[f"_{i}"].dataType).alias(f"k{i}") for i in range(spec.depth)])
    return keyed.join(p.tuples.select(*spec.keys), spec.keys, "left_semi").select(*rows.columns)


def _updated(how, spark, sf):
    p = _start(spark, sf)
    s = p.store(2)
    rows = cut(_known_rows(spark, sf, p), "rows")
    if how == "tuplewise":
        classes, _ = maintain.update_tuplewise(s, rows)
    else:
        classes = maintain.batch_update(s, maintain.signed_deltas(p.spec, rows), how)
    return p.named(classes.filter("kept")).select(*_dims(p.spec), *p.spec.states)


def _updated_sql(cap: int = 2) -> str:
    old, new = _events(OLD), _events(NEW)
    keys = ["d0", "d1", "d2", "d3"]
    rows = f"{oracles.base(old)} UNION ALL SELECT n.* FROM ({oracles.base(new)}) n SEMI JOIN ({oracles.base(old)}) o ON {' AND '.join(f'n.{k} = o.{k}' for k in keys)}"
    on = " AND ".join(f"(t{i} IS NULL OR t{i} = x.d{i})" for i in range(4))
    return f"{oracles.selection_ctes(old, cap, 'suffix')}, x AS ({oracles.tuples(old, rows)}) SELECT {oracles._named(old, 't')}, CAST(SUM(x.cnt) AS BIGINT) AS cnt, CAST(SUM(x.sum_cents) AS BIGINT) AS sum_cents, MIN(x.min_cents) AS min_cents, MAX(x.max_cents) AS max_cents FROM cls JOIN sel s ON cls.k = s.k JOIN x ON {on} WHERE s.kept GROUP BY cls.k, t0, t1, t2, t3"


def _inserted(spark, sf):
    p = _start(spark, sf)
    return _all_words(spark, sf, maintain.insert_classes(p.classes, p.spec, _events(NEW).base(spark, sf)))


def _deleted(spark, sf):
    """The class store after deletions: the bounded store's way at a cap of 1."""
    return _all_words(spark, sf, evolve.delete(parts(spark, sf, "events").store(1), _events(NEW).base(spark, sf), _events(OLD).base(spark, sf)).classes)


def _words_of(spark, sf, cube: Cube) -> DataFrame:
    return dictionary(cube.base(spark, sf), cube.spec)


def _bounded(p: Parts, store: BoundedStore) -> DataFrame:
    """Every class of a store with its selection; derived ones have no value."""
    return p.named(store.classes).select(*_dims(p.spec), "n_tuples", "cost", "kept", F.coalesce("plan_dim", F.lit(-1)).alias("plan_dim"), *p.spec.states)


def _bounded_insert(name, drillable, cap, spark, sf):
    """A store of the older rows takes the newer ones, with new tuples, classes and values."""
    start, rows = Parts(spark, sf, _older(name), f"{name}_start"), _newer(name).base(spark, sf)
    return _bounded(parts(spark, sf, name), evolve.insert(start.store(cap, drillable), rows, _words_of(spark, sf, _newer(name))))


def _bounded_delete(name, drillable, cap, spark, sf):
    """A store of all rows loses the newer ones."""
    p = parts(spark, sf, name)
    return _bounded(p, evolve.delete(p.store(cap, drillable), _newer(name).base(spark, sf), _older(name).base(spark, sf)))


def _bounded_sql(cube: Cube, cap: int, drillable: str) -> str:
    states = ", ".join(f"CASE WHEN s.kept THEN cls.{x} END AS {x}" for x in cube.spec.states)
    return f"{oracles.selection_ctes(cube, cap, drillable)} SELECT {oracles._named(cube, 't')}, cls.n_tuples AS n_tuples, s.cost AS cost, s.kept AS kept, COALESCE(s.plan_dim, -1) AS plan_dim, {states} FROM cls JOIN sel s ON cls.k = s.k"


def _all_words(spark, sf, classes):
    p = parts(spark, sf, "events")
    return p.named(classes).select(*_dims(p.spec), "n_tuples", *p.spec.states)


def _measure_update(spark, sf):
    """Rows with event_id % 7 = 0 gain 100 cents: the changed tuples enter their leaves again and go up along feeds."""
    p = parts(spark, sf, "events")
    rows = p.base.withColumn("value", F.col("value") + F.when(F.col("event_id") % 7 == 0, 1).otherwise(0))
    keys = distinct_tuples(_events("WHERE event_id % 7 = 0").base(spark, sf), p.spec).select(*p.spec.keys)
    touched = distinct_tuples(rows, p.spec).join(keys, p.spec.keys, "left_semi")
    return p.named(evolve.refresh(p.store(2), touched).filter("kept")).select(*_dims(p.spec), *p.spec.states)


def _measure_update_sql() -> str:
    cube = CUBES["events"]()
    rows = oracles.base(cube).replace("CAST(ROUND(value * 100) AS BIGINT)", "CAST(ROUND((value + CASE WHEN event_id % 7 = 0 THEN 1 ELSE 0 END) * 100) AS BIGINT)")
    return f"{oracles.selection_ctes(cube, 2, 'suffix')}, n AS ({oracles.ctes(cube, rows)} SELECT * FROM cls) SELECT {oracles._named(cube, 'n.t')}, n.cnt AS cnt, n.sum_cents AS sum_cents, n.min_cents AS min_cents, n.max_cents AS max_cents FROM n JOIN sel s ON n.k = s.k WHERE s.kept"


def _pending(spark, sf):
    p = _start(spark, sf)
    rows = cut(_known_rows(spark, sf, p), "rows")
    deltas = maintain.signed_deltas(p.spec, rows)
    waits = maintain.pending_calls(p.store(2), deltas)
    _, calls = maintain.propagate(p.store(2), maintain._at_leaves(p.store(2), deltas))
    made = calls.groupBy("id").agg(F.count("*").alias("made"))
    return waits.join(made, "id", "full").select(F.coalesce(F.col("calls") == F.col("made"), F.lit(False)).alias("agrees")).groupBy("agrees").agg(F.count("*").alias("n"))


def _pending_sql() -> str:
    """Kept classes over several tuples that cover a changed one: each waits for as many messages as come."""
    old, new = _events(OLD), _events(NEW)
    keys = [f"d{i}" for i in range(4)]
    on = " AND ".join(f"(t{i} IS NULL OR t{i} = g.d{i})" for i in range(4))
    hit = f"SELECT DISTINCT {', '.join(f'n.{k}' for k in keys)} FROM ({oracles.base(new)}) n SEMI JOIN ({oracles.base(old)}) o ON {' AND '.join(f'n.{k} = o.{k}' for k in keys)}"
    return f"{oracles.selection_ctes(old, 2, 'suffix')}, g AS ({hit}) SELECT TRUE AS agrees, COUNT(DISTINCT cls.k) AS n FROM cls JOIN sel s ON cls.k = s.k AND s.kept JOIN g ON {on} WHERE cls.n_tuples > 1"


def _extremes(spark, sf):
    p = parts(spark, sf, "events")
    ids = maintain.extremes_to_recompute(p.store(1), _events(NEW).base(spark, sf))
    return p.named(p.classes.join(ids, "class_id")).select(*_dims(p.spec))


def _extremes_sql() -> str:
    cube, new = CUBES["events"](), _events(NEW)
    on = " AND ".join(f"(t{i} IS NULL OR t{i} = g.d{i})" for i in range(4))
    return f"{oracles.ctes(cube)}, g AS ({oracles.tuples(new)}) SELECT {oracles._named(cube, 't')} FROM cls JOIN g ON {on} GROUP BY k, t0, t1, t2, t3, cls.min_cents, cls.max_cents HAVING MIN(g.min_cents) = cls.min_cents OR MAX(g.max_cents) = cls.max_cents"


# -- baselines and measures -----------------------------------------------------
def _views(spark, sf):
    p = parts(spark, sf, "retail")
    sizes = baselines.view_sizes(p.tuples, p.spec)
    return spark.createDataFrame([(i, m, g, sizes[m]) for i, (m, g) in enumerate(baselines.greedy_views(sizes, p.spec.depth, k=5))], "step int, mask int, benefit bigint, cells bigint")


def _view_answer(spark, sf):
    p = parts(spark, sf, "retail")
    sizes = baselines.view_sizes(p.tuples, p.spec)
    chosen = [m for m, _ in baselines.greedy_views(sizes, p.spec.depth, k=3)]
    got, _ = baselines.view_query(p.tuples, p.spec, 0b01100, chosen, sizes)
    return got.select(F.col("k2").alias("ship_year"), F.col("k3").alias("l_linenumber"), *p.spec.states)


def _scan(spark, sf):
    p = parts(spark, sf, "events")
    q = workloads.point_queries(p.tuples, p.spec, 200)
    direct = baselines.scan_query(p.tuples, q, p.spec)
    ours = query.point_query(p.store(2), q)
    same = F.lit(True)
    for s in p.spec.states:
        same = same & F.col(f"a.{s}").eqNullSafe(F.col(f"b.{s}"))
    return direct.alias("a").join(ours.alias("b"), "qid").groupBy(same.alias("agrees")).agg(F.count("*").alias("n"))


def _merge_baseline(spark, sf):
    p = _start(spark, sf)
    classes, temporary = baselines.class_store_merge(p.store(1), _events(NEW).base(spark, sf))
    return classes.agg(F.count("*").alias("n_classes"), F.sum("cnt").alias("total_cnt")).crossJoin(temporary.agg(F.count("*").alias("n_temporary")))  # one row each


def _merge_sql() -> str:
    cube, new = CUBES["events"](), _events(NEW)
    return f"SELECT * FROM ({oracles.ctes(cube)} SELECT COUNT(*) AS n_classes, CAST(SUM(cnt) AS BIGINT) AS total_cnt FROM cls), ({oracles.ctes(new)} SELECT COUNT(*) AS n_temporary FROM c)"


def _other_graph(kind, spark, sf):
    p = parts(spark, sf, "events")
    nodes, edges = (baselines.single_tuple_condense if kind == "condensed" else baselines.suffix_shared_graph)(p.cells, p.spec)
    s = select_sweep(cut(nodes), cut(edges), [1, 2, 3, 8], p.spec.depth)
    return s.groupBy("cap").agg(F.count("*").alias("n_nodes"), F.count_if("kept").alias("kept"), F.max("cost").alias("max_cost"))


def _child_sums(spark, sf):
    p = parts(spark, sf, "orders")
    return measures.check_child_sums(p.store(1)).agg(F.count("*").alias("violations"))


def _verify(name, cap, drillable, spark, sf):
    return measures.verify_store(parts(spark, sf, name).store(cap, drillable)).agg(F.count("*").alias("mismatches"))


def _storage_sql(cube: Cube, cap: int, drillable: str) -> str:
    return f"{oracles.selection_ctes(cube, cap, drillable)} SELECT n_classes, kept, n_classes - kept AS derived, n_cells, 1000 * kept // n_classes AS of_classes, 1000 * kept // n_cells AS of_cells FROM (SELECT COUNT(*) AS n_classes, COUNT(*) FILTER (WHERE kept) AS kept FROM sel), (SELECT COUNT(*) AS n_cells FROM c)"


def _equal_at_one(spark, sf):
    p = parts(spark, sf, "events")
    s = p.store(1, "any").classes
    both = s.select("class_id", *p.spec.states).exceptAll(p.classes.select("class_id", *p.spec.states))
    return both.agg(F.count("*").alias("different"))


def _tuplewise_calls(spark, sf):
    """Messages: one by one, in a batch, and the classes a batch touches."""
    p = _start(spark, sf)
    s, rows = p.store(2), cut(_known_rows(spark, sf, p), "rows")
    _, single = maintain.update_tuplewise(s, rows)
    applied, calls = maintain.propagate(s, maintain._at_leaves(s, maintain.signed_deltas(p.spec, rows)))
    return measures.maintenance_cost(applied, calls).crossJoin(single.agg(F.count("*").alias("single_calls"))).select(F.expr("calls <= single_calls").alias("batch_sends_no_more"), F.expr("touched > 0").alias("touched_any"))  # one row each


def _exp(name, data, spark, sf, **more):
    return getattr(experiments, name)(spark, sf, data, **more)


def _streamed(spark, sf):
    """The store of the older events, kept current from a stream of the newer ones."""
    p = _start(spark, sf)
    live = StreamedClasses(spark, p.spec, p.classes)
    live.follow(table_stream(spark, sf, "events").filter("event_id % 10 = 0")).awaitTermination()
    return _all_words(spark, sf, live.latest)


def _stream_windows(spark, sf):
    got = collected(windowed_counts(table_stream(spark, sf, "events"), late="100 days"), "complete")
    return got.select(F.unix_timestamp("w.start").alias("start"), "event_type", "n")


def _stream_sliding(spark, sf):
    got = collected(windowed_counts(table_stream(spark, sf, "events"), "1 hour", "30 minutes", late="100 days"), "complete")
    return got.select(F.unix_timestamp("w.start").alias("start"), "event_type", "n")


def _stream_sessions(spark, sf):
    got = collected(sessions(table_stream(spark, sf, "events"), "6 hours", late="100 days"), "complete")
    return got.select("user_id", F.unix_timestamp("w.start").alias("start"), "n")


def _stream_distinct(spark, sf):
    """Rows of a stream in which every event arrives twice, each taken once."""
    stream = table_stream(spark, sf, "events").withColumn("ts", F.col("ts").cast("timestamp"))
    twice = stream.withColumn("copy", F.explode(F.array(F.lit(1), F.lit(2))))
    once = twice.withWatermark("ts", "100 days").dropDuplicatesWithinWatermark(["event_id"])
    return collected(once.select("event_id", "event_type")).groupBy("event_type").agg(F.count("*").alias("n"), F.sum("event_id").alias("ids"))


def _stream_static(spark, sf):
    """A stream beside a table at rest: events by the market segment of the customer with the user's number."""
    customer = spark.read.parquet(f"{sf}/customer.parquet").select(F.col("c_custkey").cast("bigint").alias("user_id"), "c_mktsegment")
    stream = table_stream(spark, sf, "events").withColumn("user_id", F.col("user_id").cast("bigint"))
    return collected(stream.join(customer, "user_id").groupBy("c_mktsegment").agg(F.count("*").alias("n")), "complete")


def _sessions_sql() -> str:
    new = "SELECT *, CASE WHEN LAG(ts) OVER w IS NULL OR ts - LAG(ts) OVER w > INTERVAL 6 HOUR THEN 1 ELSE 0 END AS opens FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts)"
    return f"SELECT user_id, epoch_us(MIN(ts)) // 1000000 AS start, COUNT(*) AS n FROM (SELECT *, SUM(opens) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM ({new})) GROUP BY user_id, s"


def _class_store_tuplewise(spark, sf):
    """The class store after measure changes that were applied one tuple after the other."""
    p = _start(spark, sf)
    rows = cut(_known_rows(spark, sf, p), "rows")
    applied = baselines.class_store_update_tuplewise(p.store(1), maintain.signed_deltas(p.spec, rows))
    classes = maintain.apply_deltas(p.store(1), applied.groupBy("id").agg(*merge(p.spec)))
    return p.named(classes).select(*_dims(p.spec), *p.spec.states)


def _class_store_range(spark, sf):
    p = parts(spark, sf, "retail")
    r = spark.createDataFrame(RANGES, "qid int, dim int, lo bigint, hi bigint")
    return query.range_query(p.store(1, "any"), r, "total").select("qid", "n_cells", *maintain.additive(p.spec))


def _measure_units(spark, sf):
    """Values kept with one measure and with both: the structure is the same, each kept class holds more."""
    p = parts(spark, sf, "retail")
    kept = p.store(2, "any").classes.agg(F.count_if("kept").alias("kept"))
    return kept.select(F.explode(F.sequence(F.lit(1), F.lit(len(p.spec.measures)))).alias("n_measures"), "kept").withColumn("units", F.col("kept") * F.col("n_measures"))


def _structure_sql() -> str:
    cube = CUBES["events"]()
    head = oracles.feeds(cube, 2).rpartition(" SELECT src.src AS src")
    earlier = " OR ".join(f"(x.t{i} IS NOT NULL AND p.t{i} IS NULL AND {i} < e.dim)" for i in range(cube.spec.depth))
    kinds = f"SELECT CASE WHEN {earlier} THEN 'edges_link' ELSE 'edges_tree' END AS part, COUNT(*) AS n FROM edge e JOIN cls p ON e.pk = p.k JOIN cls x ON e.ck = x.k GROUP BY 1"
    return f"{head[0]}, f AS (SELECT src.src AS src{head[2]}) {kinds} UNION ALL SELECT 'sources', COUNT(*) FROM src UNION ALL SELECT 'feeds', COUNT(*) FROM f"


def _routed_group_by(spark, sf):
    p = parts(spark, sf, "events")
    return CubeRouter(p.store(3, "any")).group_by(["event_type", "weekday"], {"event_hour": 5})


def _masks(spark, sf):
    p = parts(spark, sf, "events")
    CubeRouter(p.store(2)).register(spark, "events_cube")
    return spark.sql(f"SELECT m.mask, m.level, COUNT(c.class_id) AS n_classes FROM cube_masks({p.spec.depth}) m LEFT JOIN events_cube_classes c ON m.mask = " + " + ".join(f"IF(c.{d.name} = '*', 0, {1 << i})" for i, d in enumerate(p.spec.dims)) + " GROUP BY m.mask, m.level")


#: The example's classes and cells are those of its stores, products and seasons in lineitem.
_given = {"ex": "shop"}
for _n in ("ex", "retail", "sparse", "orders", "events", "docs", "star", "json", "conv"):
    _add(f"classes_{_n}", partial(_classes, _given.get(_n, _n)), oracles.classes(CUBES[_given.get(_n, _n)]()))
for _n in ("ex", "retail", "events", "docs"):
    _add(f"cells_full_cube_{_n}", partial(_cells, _given.get(_n, _n)), oracles.cells(CUBES[_given.get(_n, _n)]()))
    _add(f"classes_descend_{_n}", partial(_classes, _n, how="descend"), oracles.classes(CUBES[_n]()))
_add("cells_by_level_events", partial(_cells, "events", how="by_level"), oracles.cells(CUBES["events"]()))
_add("classes_by_level_docs", partial(_classes, "docs", how="by_level"), oracles.classes(CUBES["docs"]()))
_add("kept_values_structure_first_events", partial(_structure_first, "events"), f"{oracles.selection_ctes(CUBES['events'](), 2, 'suffix')} SELECT {oracles._named(CUBES['events'](), 't')}, cnt, sum_cents, min_cents, max_cents FROM cls JOIN sel s ON cls.k = s.k WHERE s.kept")
for _n in ("ex", "events", "docs"):
    for _d in ("suffix", "any"):
        _add(f"edges_{_d}_{_n}", partial(_edges, _n, _d), oracles.edges(CUBES[_n](), _d))
    _add(f"prefix_nodes_{_n}", partial(_prefixes, _n), _prefix_sql(CUBES[_n]()))
    for _cap in (1, 2, 3):
        _add(f"select_cap{_cap}_{_n}", partial(_select, _n, _cap, "suffix"), oracles.selection(CUBES[_n](), _cap, "suffix"))
    for _cap in (2, 3):
        _add(f"select_any_cap{_cap}_{_n}", partial(_select, _n, _cap, "any"), oracles.selection(CUBES[_n](), _cap, "any"))
    _add(f"select_node_cap2_{_n}", partial(_select_node, _n, 2), f"{oracles.selection_ctes(CUBES[_n](), 2, 'suffix')} SELECT {oracles._named(CUBES[_n](), 't')} FROM cls JOIN sel s ON cls.k = s.k WHERE s.kept")
    _add(f"sources_cap2_{_n}", partial(_sources, _n), oracles.sources(CUBES[_n](), 2, "suffix"))
_add("initial_cost_orders", partial(_initial, "orders", "suffix"), f"{oracles.selection_ctes(CUBES['orders'](), None, 'suffix')} SELECT {oracles._named(CUBES['orders'](), 't')}, s.cost AS cost FROM cls JOIN sel s ON cls.k = s.k")
_add("initial_cost_any_orders", partial(_initial, "orders", "any"), f"{oracles.ctes(CUBES['orders']())} SELECT {oracles._named(CUBES['orders'](), 't')}, n_tuples AS cost FROM cls")
_add("initial_cost_tuples_orders", partial(_tuple_cost, "orders"), ORACLE_SQL["initial_cost_any_orders"])
for _n, _d in (("retail", "any"), ("sparse", "suffix"), ("orders", "suffix"), ("orders", "any"), ("events", "any")):
    _add(f"cap_sweep_{_d}_{_n}", partial(_sweep, _n, [1, 2, 3, 5, 8], _d), oracles.sweep(CUBES[_n](), [1, 2, 3, 5, 8], _d))
_add("feeds_cap2_events", partial(_feeds, "events"), oracles.feeds(CUBES["events"](), 2))
_add("feeds_cap2_ex", partial(_feeds, "ex"), "SELECT * FROM (VALUES ('S1|P1|s', 'S1|*|s'), ('S1|P2|s', 'S1|*|s')) AS t(src, dst)")
_add("point_sources_events", partial(_points, "events", 2, "suffix", "sources", "contain"), _cells_oracle := f"{oracles.ctes(CUBES['events']())} SELECT {oracles._named(CUBES['events'](), 'd')}, cnt, sum_cents, min_cents, max_cents FROM c")
_add("point_plan_events", partial(_points, "events", 3, "any", "plan", "contain"), _cells_oracle)
_add("point_search_events", partial(_points, "events", 3, "any", "search", "contain"), _cells_oracle)
_add("point_walk_events", partial(_points, "events", 2, "suffix", "sources", "walk"), _cells_oracle)
_add("point_class_store_events", partial(_points, "events", 1, "suffix", "sources", "contain"), _cells_oracle)
_add("point_sources_docs", partial(_points, "docs", 3, "any", "sources", "contain"), f"{oracles.ctes(CUBES['docs']())} SELECT {oracles._named(CUBES['docs'](), 'd')}, cnt, sum_chars, min_chars, max_chars FROM c")
_add("query_cost_events", partial(_bounded_cost, "events", 3, "any"), _cost_sql(CUBES["events"](), 3, "any"))
_add("range_cells_retail", partial(_ranges, "cells"), _range_sql("cells"))
_add("range_total_retail", partial(_ranges, "total"), _range_sql("total"))
for _how in ("feeds", "route", "tuplewise"):
    _add(f"batch_update_{_how}_events" if _how != "tuplewise" else "update_tuplewise_events", partial(_updated, _how), _updated_sql())
_add("insert_events", _inserted, oracles.classes(CUBES["events"]()))
_add("delete_events", _deleted, oracles.classes(_events(OLD)))
for _n, _d, _cap in (("events", "suffix", 2), ("events", "any", 3), ("orders", "any", 2), ("docs", "suffix", 2)):
    _add(f"insert_bounded_{_d}_{_n}", partial(_bounded_insert, _n, _d, _cap), _bounded_sql(CUBES[_n](), _cap, _d))
    _add(f"delete_bounded_{_d}_{_n}", partial(_bounded_delete, _n, _d, _cap), _bounded_sql(_older(_n), _cap, _d))
_add("measure_update_events", _measure_update, _measure_update_sql())
_add("pending_calls_events", _pending, _pending_sql())
_add("minmax_delete_events", _extremes, _extremes_sql())
_add("update_modes_events", _tuplewise_calls, "SELECT TRUE AS batch_sends_no_more, TRUE AS touched_any")
_add("greedy_views_retail", _views)
_add("view_answer_retail", _view_answer, f"SELECT CAST(d2 AS BIGINT) AS ship_year, CAST(d3 AS BIGINT) AS l_linenumber, {oracles._fold(CUBES['retail']())} FROM ({oracles.tuples(CUBES['retail']())}) GROUP BY ALL")
_add("scan_query_events", _scan, "SELECT TRUE AS agrees, CAST(200 AS BIGINT) AS n")
_add("class_store_merge_events", _merge_baseline, _merge_sql())
for _kind in ("condensed", "suffix_shared"):
    _add(f"select_{_kind}_events", partial(_other_graph, _kind))
_add("child_sums_orders", _child_sums, "SELECT CAST(0 AS BIGINT) AS violations")
_add("verify_store_orders", partial(_verify, "orders", 2, "suffix"), "SELECT CAST(0 AS BIGINT) AS mismatches")
_add("verify_store_any_docs", partial(_verify, "docs", 3, "any"), "SELECT CAST(0 AS BIGINT) AS mismatches")
_add("cap_one_equals_class_store", _equal_at_one, "SELECT CAST(0 AS BIGINT) AS different")
for _n, _d in (("events", "suffix"), ("orders", "any")):
    _add(f"storage_{_d}_{_n}", lambda spark, sf, n=_n, d=_d: measures.storage_report(parts(spark, sf, n).store(2, d)), _storage_sql(CUBES[_n](), 2, _d))
_add("structure_size_events", lambda spark, sf: measures.structure_size(parts(spark, sf, "events").store(2)), _structure_sql())
_add("cost_histogram_events", lambda spark, sf: measures.cost_histogram(initial_cost((p := parts(spark, sf, "events")).classes, p.edges("any"), p.spec.depth)), f"{oracles.ctes(CUBES['events']())} SELECT n_tuples AS cost, COUNT(*) AS n FROM cls GROUP BY n_tuples")
_add("build_cost_events", lambda spark, sf: measures.build_cost(parts(spark, sf, "events").store(2)), f"{oracles.selection_ctes(CUBES['events'](), 2, 'suffix')} SELECT (SELECT COUNT(*) FROM c) AS temporary, (SELECT COUNT(*) FROM sel WHERE kept) AS needed")
# -- experiments and streams -------------------------------------------------------
for _data in ("zipf", "weather"):
    for _d in ("suffix", "any"):
        _add(f"exp_cap_storage_{_d}_{_data}", partial(_exp, "cap_storage", _data, drillable=_d), oracles.sweep(experiments.cube_of(_data), list(experiments.CAPS), _d))
    _add(f"exp_point_cost_{_data}", partial(_exp, "point_cost", _data))
    _add(f"exp_range_cost_{_data}", partial(_exp, "range_cost", _data))
    _add(f"exp_maintenance_{_data}", partial(_exp, "maintenance", _data))


def _sweeps_sql(of: list[tuple[str, Cube, str]]) -> str:
    """Sweeps over caps 1 to 3, one below the other, each with further columns."""
    return " UNION ALL ".join(f"SELECT *, {more} FROM ({oracles.sweep(cube, [1, 2, 3], drillable)})" for more, cube, drillable in of)


def _rows_sql() -> str:
    part = lambda k: f"(SELECT COUNT(*) // {k} FROM lineitem)"
    return _sweeps_sql([(f"CAST({part(k)} AS INTEGER) AS n_rows", experiments.cube_of("zipf", part(k)), "any") for k in (8, 4, 2, 1)])


def _dims_sql() -> str:
    c = experiments.cube_of("weather")
    return _sweeps_sql([(f"{d} AS n_dims", Cube(c.spec.first(d), c.sql, c.duck_sql), "any") for d in range(2, c.spec.depth + 1)])


def _measures_sql() -> str:
    c = experiments.cube_of("weather")
    one = oracles.sweep(Cube(c.spec.measured(1), c.sql, c.duck_sql), [1, 2, 3], "any")
    return f"SELECT s.*, CAST(m AS INTEGER) AS n_measures, kept * m AS units FROM ({one}) s, range(1, {len(c.spec.measures) + 1}) r(m)"


def _ablation_sql() -> str:
    out = []
    for skew in (0.0, 0.8, 1.2):
        c = zipf(None, skew)
        for order, spec in (("given", c.spec), ("reversed", c.spec.reordered(list(range(c.spec.depth))[::-1]))):
            out.append((f"{int(skew * 10)} AS skew, '{order}' AS dim_order", Cube(spec, c.sql, c.duck_sql), "suffix"))
    return _sweeps_sql(out)


_add("exp_rows_storage_zipf", experiments.rows_storage, _rows_sql())
_add("exp_dims_storage_weather", experiments.dims_storage, _dims_sql())
_add("exp_measures_storage_weather", experiments.measures_storage, _measures_sql())
_add("exp_ablation_zipf", experiments.ablation, _ablation_sql())
_add("stream_maintain_events", _streamed, oracles.classes(CUBES["events"]()))
_add("stream_tumbling_events", _stream_windows, "SELECT epoch_us(date_trunc('hour', ts)) // 1000000 AS start, event_type, COUNT(*) AS n FROM events GROUP BY ALL")
_add("stream_sliding_events", _stream_sliding, "SELECT epoch_us(s) // 1000000 AS start, event_type, COUNT(*) AS n FROM (SELECT event_type, UNNEST([date_trunc('hour', ts) + h * INTERVAL 30 MINUTE for h in [-1, 0, 1]]) AS s, ts FROM events) WHERE ts >= s AND ts < s + INTERVAL 1 HOUR GROUP BY ALL")
_add("stream_sessions_events", _stream_sessions, _sessions_sql())
_add("stream_distinct_events", _stream_distinct, "SELECT event_type, COUNT(*) AS n, CAST(SUM(event_id) AS BIGINT) AS ids FROM events GROUP BY event_type")
_add("stream_static_join_events", _stream_static, "SELECT c_mktsegment, COUNT(*) AS n FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment")
_add("class_store_tuplewise_events", _class_store_tuplewise, _updated_sql(1))
_add("range_total_class_store_retail", _class_store_range, _range_sql("total"))
_add("storage_units_measures_retail", _measure_units, f"{oracles.selection_ctes(CUBES['retail'](), 2, 'any')} SELECT CAST(m AS INTEGER) AS n_measures, kept, kept * m AS units FROM (SELECT COUNT(*) FILTER (WHERE kept) AS kept FROM sel), range(1, 3) r(m)")
_add("router_group_by_events", _routed_group_by, f"SELECT d0 AS event_type, d3 AS weekday, {oracles._fold(CUBES['events']())} FROM ({oracles.tuples(CUBES['events']())}) WHERE d1 = '5' GROUP BY ALL")
_add("router_masks_events", _masks, f"{oracles.ctes(CUBES['events']())} SELECT CAST(m AS INTEGER) AS mask, CAST(bit_count(CAST(m AS INTEGER)) AS INTEGER) AS level, COUNT(k) AS n_classes FROM range(16) r(m) LEFT JOIN cls ON m = (t0 IS NOT NULL)::INT + 2 * (t1 IS NOT NULL)::INT + 4 * (t2 IS NOT NULL)::INT + 8 * (t3 IS NOT NULL)::INT GROUP BY m")
for _name, (_run, _sql) in relational.QUERIES.items():
    _add(_name, _run, _sql)

__all__ = ["ORACLE_SQL", "QUERIES", "parts", "weather", "zipf"]
