"""Groups of linked items: links among items that share a bucket, and connected components.

``link_buckets`` never lists all pairs of a bucket.  Each bucket first tests its members against its smallest one
(a star); a bucket of thousands of copies costs one test a copy.  Buckets whose members are not all connected then
are *mixed*: whatever their size they are dealt anew by finer keys, on which pairs of different components meet.
Every pair is confirmed on the items themselves, whatever made it a candidate.

``components`` hooks every vertex to its smallest neighbour, jumps pointers to the roots, contracts the edges and
repeats: logarithmic rounds, plain joins and grouped minima, every round written to the shared folder.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import cut, discard, release

#: Parts in which buckets are brought together, one after the other.
PASSES = 4


def _roots(edges: DataFrame) -> DataFrame:
    """u, p: each vertex of ``edges`` (u < v) with the root of its tree of smallest neighbours."""
    both = edges.select("u", "v").union(edges.select(F.col("v").alias("u"), F.col("u").alias("v")))
    at = cut(both.groupBy("u").agg(F.min("v").alias("p")).select("u", F.least("u", "p").alias("p")), "parents")
    while True:
        up = at.select(F.col("u").alias("p"), F.col("p").alias("q"))
        # two jumps a round; roots point to themselves
        once = at.join(up, "p").select("u", F.col("q").alias("p"))
        jumped = cut(once.join(up, "p").select("u", F.col("q").alias("p"), (F.col("p") == F.col("q")).alias("still")), "parents")
        settled = not jumped.filter("NOT still").limit(1).count()
        discard(at)
        at = jumped.select("u", "p")
        if settled:
            return at


def components(links: DataFrame) -> DataFrame:
    """id, component (smallest id reachable) for every id that occurs in ``links`` (columns a, b); others are alone."""
    ends = links.filter("a <> b").select(F.least("a", "b").alias("u"), F.greatest("a", "b").alias("v"))
    edges = cut(ends.distinct(), "edges")
    label: DataFrame | None = None
    while edges.limit(1).count():
        parent = _roots(edges)
        old = edges
        p, q = parent.toDF("u", "pu"), parent.toDF("v", "pv")
        moved = old.join(p, "u").join(q, "v").filter("pu <> pv")
        edges = cut(moved.select(F.least("pu", "pv").alias("u"), F.greatest("pu", "pv").alias("v")).distinct(), "edges")
        discard(old)
        if label is None:
            label = parent.toDF("id", "component")
            continue
        new = label.join(parent.toDF("component", "p"), "component", "left")
        new = cut(new.select("id", F.coalesce("p", "component").alias("component")), "labels")
        discard(label, parent)
        label = new
    if label is None:
        return edges.select(F.col("u").alias("id"), F.col("v").alias("component"))
    discard(edges)
    return label


def in_parts(make: Callable[[Callable[[DataFrame], DataFrame]], DataFrame], column: str, parts: int, what: str, codec: str | None = None) -> DataFrame:
    """The rows of ``make``, made and written in parts by a hash of ``column``, so that only one part lies in shuffle files at a time.

    ``make`` gets a function that takes the part of a frame with that column.
    """
    done = []
    for i in range(parts):
        part = (lambda df: df) if parts == 1 else (lambda df, i=i: df.filter(F.pmod(F.xxhash64(column), F.lit(parts)) == i))
        done.append(cut(make(part), what, codec=codec))
        release(done[-1].sparkSession)
    return reduce(DataFrame.unionByName, done)


class _Tests:
    """Confirmed links so far, and the pairs that need no second test."""

    def __init__(self, gathered: DataFrame, prepare: Callable[[DataFrame, DataFrame], DataFrame], confirm: Callable[[DataFrame, DataFrame], DataFrame], parts: int = 1):
        self.gathered, self.prepare, self.confirm, self.parts = gathered, prepare, confirm, parts
        self.links: DataFrame | None = None
        self.tested: DataFrame | None = None

    def decide(self, pairs: DataFrame) -> None:
        new = pairs if self.tested is None else pairs.join(self.tested, ["a", "b"], "left_anti")
        new = cut(new, "pairs")
        release(new.sparkSession)
        ids = cut(new.select(F.col("a").alias("id")).union(new.select(F.col("b").alias("id"))).distinct(), "asked")
        known = in_parts(lambda part: self.prepare(part(self.gathered), part(ids)), "id", self.parts, "prepared", codec="zstd")
        held = in_parts(lambda part: self.confirm(part(new), known), "a", self.parts, "links")
        discard(ids, known)
        release(new.sparkSession)
        self.links = held if self.links is None else self.links.union(held)
        self.tested = new if self.tested is None else self.tested.union(new)


def _shared(members: DataFrame) -> DataFrame:
    """bucket, id, and the other columns of ``members``, a (its smallest id), of buckets with two different ids.

    Buckets are taken in ``PASSES`` parts of their hashes, so that only one part lies in shuffle files at a time.
    """
    own, parts = Window.partitionBy("bucket"), []
    for i in range(PASSES):
        some = members.filter(F.pmod("bucket", F.lit(PASSES)) == i)
        spans = some.withColumn("a", F.min("id").over(own)).withColumn("_top", F.max("id").over(own))
        parts.append(cut(spans.filter("a < _top").drop("_top"), "buckets"))
        release(members.sparkSession)
    return reduce(DataFrame.unionByName, parts)


def link_buckets(
    members: DataFrame, traits: DataFrame, may: Callable[[str, str], str], gather: Callable[[DataFrame], DataFrame],
    prepare: Callable[[DataFrame, DataFrame], DataFrame], confirm: Callable[[DataFrame, DataFrame], DataFrame],
    finer: Callable[[DataFrame, DataFrame], tuple[DataFrame, str]], parts: int = 1, more: DataFrame | None = None,
) -> DataFrame:
    """Confirmed links (a, b) that connect all ids which share a bucket and belong together.

    ``members``: bucket, id.  ``traits``: id and columns small enough to travel with a pair; ``may("x", "y")`` is an
    SQL condition over them, as x_name and y_name, that links satisfy.  ``gather`` gets the ids (column id) that
    share a bucket, once, and returns the items.  ``prepare(items, ids)`` gives of these what ``confirm(pairs,
    prepared)`` needs to keep the pairs (a, b) that hold.  ``finer(items, rows)`` gets the rows (bucket, id) of mixed
    buckets and returns rows (key, id, further columns) and a condition on two of
    them, as x_name and y_name, that all links among those rows satisfy under some key.

    With ``parts`` > 1 items are prepared and pairs confirmed in so many parts, and so are pairs under finer keys: there the rows of
    ``finer`` name their bucket, only rows of one bucket are paired, and all lie in files of their own, which go.
    Pairs of ``more`` (a, b, n; a < b) are tested as well, whatever their buckets: of each b that with the largest n
    first, the others where they remain unconnected.
    """
    named = [c for c in traits.columns if c != "id"]
    shared = _shared(members)
    items = gather(shared.select("id").distinct())
    release(items.sparkSession)
    tests = _Tests(items, prepare, confirm, parts)
    side = lambda x, i: traits.select(F.col("id").alias(i), *[F.col(c).alias(f"{x}_{c}") for c in named])
    spokes = shared.filter("a < id").select("a", F.col("id").alias("b")).distinct()
    spokes = spokes.join(side("y", "b"), "b").join(side("x", "a"), "a").filter(may("x", "y")).select("a", "b")
    if more is not None:
        spokes = spokes.union(more.groupBy("b").agg(F.expr("max(struct(n, -a AS a))").alias("_most")).selectExpr("-_most.a AS a", "b")).distinct()
    tests.decide(spokes)

    def mixed() -> tuple[DataFrame, DataFrame | None]:
        """bucket, id, component of the buckets whose members are not all connected; the pairs of ``more`` that are not."""
        at = components(tests.links)
        rows = shared.select("bucket", "id").join(at, "id", "left").withColumn("component", F.coalesce("component", "id"))
        spans = rows.groupBy("bucket").agg(F.min("component").alias("lo"), F.max("component").alias("hi"), F.count("*").alias("n"))
        # a bucket of two is decided by its star
        out = cut(rows.join(spans.filter("lo < hi AND n > 2").select("bucket"), "bucket"), "mixed")
        apart = None
        if more is not None:
            beside = more.join(at.toDF("a", "_a"), "a", "left").join(at.toDF("b", "_b"), "b", "left")
            apart = cut(beside.filter("coalesce(_a, a) <> coalesce(_b, b)").select("a", "b"), "apart")
        discard(at)
        return out, apart

    def paired(rows: DataFrame, key: str, condition: str) -> DataFrame:
        other = [c for c in rows.columns if c not in (key, "id")]
        of = lambda x, i: rows.select(key, F.col("id").alias(i), *[F.col(c).alias(f"{x}_{c}") for c in other])
        return of("x", "a").join(of("y", "b"), key).filter(f"a < b AND x_component <> y_component AND {condition}").select("a", "b").distinct()

    rest, apart = mixed()
    keyed, condition = finer(items, rest.select("bucket", "id"))
    at = cut(rest.select("id", "component").distinct(), "components")
    condition = f"{may('x', 'y')} AND {condition}"
    if parts == 1:
        rows = cut(keyed.join(at, "id").join(traits, "id"), "finer")
        release(items.sparkSession)
        met = paired(rows, "key", condition)
        tests.decide(met if apart is None else met.union(apart).distinct())
        discard(shared, rest, at, rows)
        return tests.links

    def some(part: Callable[[DataFrame], DataFrame]) -> DataFrame:
        return paired(part(keyed).join(at, "id").join(traits, "id"), "key", condition)

    pairs = in_parts(some, "bucket", parts, "met")
    discard(shared, rest, keyed, at)
    tests.decide((pairs if apart is None else pairs.union(apart)).distinct())
    discard(pairs, *([] if apart is None else [apart]))
    return tests.links
