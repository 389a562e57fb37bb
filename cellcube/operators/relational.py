"""Surrounding relational operators on the given tables, each with its SQL twin.

These are the building blocks around the cube (sources, joins, windows, sets,
sketches, JSON, arrays) as plain DataFrame plans.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

QUERIES: dict[str, tuple[Callable[[SparkSession, str], DataFrame], str | None]] = {}


def _t(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf}/{name}.parquet")


def _query(name: str, sql: str | None = None):
    def register(f):
        QUERIES[name] = (f, sql)
        return f

    return register


def cents(c: str) -> Column:
    return F.round(F.col(c) * 100).cast("bigint")


_CENTS = "CAST(ROUND({} * 100) AS BIGINT)"


@_query("rel_filter_project", f"SELECT l_orderkey, l_linenumber, {_CENTS.format('l_extendedprice')} AS cents, CASE WHEN l_quantity > 25 THEN 'many' ELSE 'few' END AS size FROM lineitem WHERE l_returnflag IN ('A', 'R') AND l_quantity BETWEEN 10 AND 40")
def filter_project(spark, sf):
    return _t(spark, sf, "lineitem").filter(F.col("l_returnflag").isin("A", "R") & F.col("l_quantity").between(10, 40)).select("l_orderkey", "l_linenumber", cents("l_extendedprice").alias("cents"), F.when(F.col("l_quantity") > 25, "many").otherwise("few").alias("size"))


@_query("rel_inner_join", f"SELECT c_mktsegment, COUNT(*) AS n, CAST(SUM({_CENTS.format('o_totalprice')}) AS BIGINT) AS cents FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY c_mktsegment")
def inner_join(spark, sf):
    return _t(spark, sf, "orders").join(_t(spark, sf, "customer"), F.col("o_custkey") == F.col("c_custkey")).groupBy("c_mktsegment").agg(F.count("*").alias("n"), F.sum(cents("o_totalprice")).alias("cents"))


@_query("rel_left_join", "SELECT c_custkey, COUNT(o_orderkey) AS n_orders FROM customer LEFT JOIN orders ON o_custkey = c_custkey GROUP BY c_custkey")
def left_join(spark, sf):
    return _t(spark, sf, "customer").join(_t(spark, sf, "orders"), F.col("o_custkey") == F.col("c_custkey"), "left").groupBy("c_custkey").agg(F.count("o_orderkey").alias("n_orders"))


@_query("rel_full_join", "SELECT COUNT(*) FILTER (WHERE d.doc_id IS NULL) AS only_labels, COUNT(*) FILTER (WHERE l.doc_id IS NULL) AS only_docs FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def full_join(spark, sf):
    d, lab = _t(spark, sf, "documents").select("doc_id"), _t(spark, sf, "labels").select(F.col("doc_id").alias("lab_id"))
    return d.join(lab, F.col("doc_id") == F.col("lab_id"), "full").agg(F.count_if(F.col("doc_id").isNull()).alias("only_labels"), F.count_if(F.col("lab_id").isNull()).alias("only_docs"))


@_query("rel_semi_join", "SELECT p_partkey, p_brand FROM part WHERE EXISTS (SELECT 1 FROM lineitem WHERE l_partkey = p_partkey AND l_quantity = 50)")
def semi_join(spark, sf):
    return _t(spark, sf, "part").join(_t(spark, sf, "lineitem").filter("l_quantity = 50"), F.col("p_partkey") == F.col("l_partkey"), "left_semi").select("p_partkey", "p_brand")


@_query("rel_anti_join", "SELECT doc_id, source FROM documents d WHERE NOT EXISTS (SELECT 1 FROM labels l WHERE l.doc_id = d.doc_id)")
def anti_join(spark, sf):
    return _t(spark, sf, "documents").join(_t(spark, sf, "labels"), "doc_id", "left_anti").select("doc_id", "source")


@_query("rel_range_join", "SELECT b.name AS name, COUNT(*) AS n FROM events e JOIN (VALUES ('low', 0, 1000), ('mid', 1000, 5000), ('high', 5000, 100000000)) AS b(name, lo, hi) ON CAST(ROUND(e.value * 100) AS BIGINT) >= b.lo AND CAST(ROUND(e.value * 100) AS BIGINT) < b.hi GROUP BY b.name")
def range_join(spark, sf):
    bins = spark.createDataFrame([("low", 0, 1000), ("mid", 1000, 5000), ("high", 5000, 100000000)], "name string, lo bigint, hi bigint")
    v = _t(spark, sf, "events").select(cents("value").alias("v"))
    return v.join(F.broadcast(bins), (F.col("v") >= F.col("lo")) & (F.col("v") < F.col("hi"))).groupBy("name").agg(F.count("*").alias("n"))


@_query("rel_asof_join", "SELECT c.event_id AS event_id, COALESCE(p.event_id, -1) AS view_id FROM (SELECT * FROM events WHERE event_type = 'purchase') c ASOF LEFT JOIN (SELECT * FROM events WHERE event_type = 'view') p ON c.user_id = p.user_id AND c.event_id >= p.event_id")
def asof_join(spark, sf):
    """The last view of the same user at or before each purchase, by one window over both (no join at all)."""
    e = _t(spark, sf, "events").filter(F.col("event_type").isin("purchase", "view")).select("user_id", "event_id", "event_type")
    w = Window.partitionBy("user_id").orderBy("event_id").rowsBetween(Window.unboundedPreceding, 0)
    seen = e.withColumn("view_id", F.last(F.when(F.col("event_type") == "view", F.col("event_id")), ignorenulls=True).over(w))
    return seen.filter("event_type = 'purchase'").select("event_id", F.coalesce("view_id", F.lit(-1)).alias("view_id"))


@_query("rel_group_having", "SELECT p_brand, COUNT(*) AS n, COUNT(DISTINCT p_type) AS n_types, MIN(p_size) AS smallest FROM part GROUP BY p_brand HAVING COUNT(*) > 10")
def group_having(spark, sf):
    return _t(spark, sf, "part").groupBy("p_brand").agg(F.count("*").alias("n"), F.count_distinct("p_type").alias("n_types"), F.min("p_size").alias("smallest")).filter("n > 10")


@_query("rel_rollup", "SELECT COALESCE(l_returnflag, '*') AS flag, COALESCE(l_linestatus, '*') AS status, COUNT(*) AS n FROM lineitem GROUP BY ROLLUP (l_returnflag, l_linestatus)")
def rollup(spark, sf):
    return _t(spark, sf, "lineitem").rollup("l_returnflag", "l_linestatus").agg(F.count("*").alias("n")).select(F.coalesce("l_returnflag", F.lit("*")).alias("flag"), F.coalesce("l_linestatus", F.lit("*")).alias("status"), "n")


@_query("rel_grouping_sets", "SELECT COALESCE(role, '*') AS role, COALESCE(CAST(turn AS VARCHAR), '*') AS turn, COUNT(*) AS n FROM conversations GROUP BY GROUPING SETS ((role), (turn), ())")
def grouping_sets(spark, sf):
    return spark.sql("SELECT coalesce(role, '*') AS role, coalesce(CAST(turn AS STRING), '*') AS turn, count(*) AS n FROM {c} GROUP BY GROUPING SETS ((role), (turn), ())", c=_t(spark, sf, "conversations"))


@_query("rel_pivot", "SELECT event_type, COUNT(*) FILTER (WHERE user_id % 3 = 0) AS g0, COUNT(*) FILTER (WHERE user_id % 3 = 1) AS g1, COUNT(*) FILTER (WHERE user_id % 3 = 2) AS g2 FROM events GROUP BY event_type")
def pivot(spark, sf):
    e = _t(spark, sf, "events").withColumn("g", F.concat(F.lit("g"), (F.col("user_id") % 3).cast("string")))
    return e.groupBy("event_type").pivot("g", ["g0", "g1", "g2"]).agg(F.count("event_id")).na.fill(0)


@_query("rel_windows", "SELECT o_orderkey, ROW_NUMBER() OVER w AS rn, RANK() OVER w AS rk, COALESCE(LAG(o_orderkey) OVER w2, -1) AS before, COUNT(*) OVER (PARTITION BY o_custkey) AS n FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), w2 AS (PARTITION BY o_custkey ORDER BY o_orderkey)")
def windows(spark, sf):
    w, w2 = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey"), Window.partitionBy("o_custkey").orderBy("o_orderkey")
    return _t(spark, sf, "orders").select("o_orderkey", F.row_number().over(w).alias("rn"), F.rank().over(w).alias("rk"), F.coalesce(F.lag("o_orderkey").over(w2), F.lit(-1)).alias("before"), F.count("*").over(Window.partitionBy("o_custkey")).alias("n"))


@_query("rel_running_sum", f"SELECT event_id, CAST(SUM({_CENTS.format('value')}) OVER (PARTITION BY user_id ORDER BY event_id ROWS UNBOUNDED PRECEDING) AS BIGINT) AS running, CAST(SUM({_CENTS.format('value')}) OVER (PARTITION BY user_id ORDER BY event_id ROWS 2 PRECEDING) AS BIGINT) AS moving FROM events")
def running_sum(spark, sf):
    w = Window.partitionBy("user_id").orderBy("event_id")
    return _t(spark, sf, "events").select("event_id", F.sum(cents("value")).over(w.rowsBetween(Window.unboundedPreceding, 0)).alias("running"), F.sum(cents("value")).over(w.rowsBetween(-2, 0)).alias("moving"))


@_query("rel_top_k_per_group", "SELECT c_nationkey, c_custkey FROM (SELECT c_nationkey, c_custkey, ROW_NUMBER() OVER (PARTITION BY c_nationkey ORDER BY CAST(ROUND(c_acctbal * 100) AS BIGINT) DESC, c_custkey) AS rn FROM customer) WHERE rn <= 3")
def top_k_per_group(spark, sf):
    w = Window.partitionBy("c_nationkey").orderBy(cents("c_acctbal").desc(), "c_custkey")
    return _t(spark, sf, "customer").withColumn("rn", F.row_number().over(w)).filter("rn <= 3").select("c_nationkey", "c_custkey")


@_query("rel_top_k", f"SELECT o_orderkey, {_CENTS.format('o_totalprice')} AS cents FROM orders ORDER BY cents DESC, o_orderkey LIMIT 20")
def top_k(spark, sf):
    return _t(spark, sf, "orders").select("o_orderkey", cents("o_totalprice").alias("cents")).orderBy(F.desc("cents"), "o_orderkey").limit(20)


@_query("rel_set_operations", "(SELECT c_nationkey AS k FROM customer INTERSECT SELECT s_nationkey FROM supplier) UNION ALL (SELECT n_nationkey FROM nation EXCEPT SELECT s_nationkey FROM supplier)")
def set_operations(spark, sf):
    c, s, n = (_t(spark, sf, t).select(F.col(k).alias("k")) for t, k in (("customer", "c_nationkey"), ("supplier", "s_nationkey"), ("nation", "n_nationkey")))
    return c.intersect(s).union(n.subtract(s))


@_query("rel_strings", "SELECT page_id, lower(regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1)) AS host, length(html) AS n, substr(url, 1, 8) AS head FROM pages")
def strings(spark, sf):
    return _t(spark, sf, "pages").select("page_id", F.lower(F.regexp_extract("url", "^[a-z]+://([^/:?#]+)", 1)).alias("host"), F.length("html").cast("bigint").alias("n"), F.substring("url", 1, 8).alias("head"))


@_query("rel_dates", "SELECT year(o_orderdate) AS y, month(o_orderdate) AS m, COUNT(*) AS n, MIN(date_diff('day', TIMESTAMP '1995-01-01', o_orderdate)) AS first_day FROM orders GROUP BY ALL")
def dates(spark, sf):
    return _t(spark, sf, "orders").groupBy(F.year("o_orderdate").cast("bigint").alias("y"), F.month("o_orderdate").cast("bigint").alias("m")).agg(F.count("*").alias("n"), F.min(F.datediff("o_orderdate", F.lit("1995-01-01").cast("date"))).cast("bigint").alias("first_day"))


@_query("rel_json", "SELECT CAST(json_extract_string(props, '$.k') AS BIGINT) AS k, COUNT(*) AS n FROM events GROUP BY 1")
def json_(spark, sf):
    return _t(spark, sf, "events").groupBy(F.get_json_object("props", "$.k").cast("bigint").alias("k")).agg(F.count("*").alias("n"))


@_query("rel_arrays", "SELECT label, i AS dim, CAST(SUM(CAST(ROUND(x * 1000) AS BIGINT)) AS BIGINT) AS total FROM (SELECT label, UNNEST(CAST(embedding AS DOUBLE[])) AS x, generate_subscripts(embedding, 1) - 1 AS i FROM embeddings) GROUP BY label, i")
def arrays(spark, sf):
    """Element-wise vector sums per label."""
    e = _t(spark, sf, "embeddings").select("label", F.posexplode(F.col("embedding").cast("array<double>")).alias("dim", "x"))
    return e.groupBy("label", F.col("dim").cast("bigint").alias("dim")).agg(F.sum(F.round(F.col("x") * 1000).cast("bigint")).alias("total"))


@_query("rel_sketch_distinct", "SELECT TRUE AS near")
def sketch_distinct(spark, sf):
    """A mergeable distinct count: sketches per day, merged over the month, within 5 % of the exact number."""
    e = _t(spark, sf, "events")
    daily = e.groupBy(F.to_date("ts").alias("d")).agg(F.hll_sketch_agg("user_id", 12).alias("s"))
    merged = daily.agg(F.hll_sketch_estimate(F.hll_union_agg("s")).alias("about"))
    exact = e.agg(F.count_distinct("user_id").alias("exact"))
    return merged.crossJoin(exact).select((F.abs(F.col("about") - F.col("exact")) * 20 <= F.col("exact")).alias("near"))  # one row each


@_query("rel_sample", "SELECT COUNT(*) AS n FROM events WHERE event_id % 16 = 3")
def sample(spark, sf):
    """A repeatable sample by arithmetic on the key: the same rows in any partitioning."""
    return _t(spark, sf, "events").filter("event_id % 16 = 3").agg(F.count("*").alias("n"))


@_query("rel_csv_json_orc_round_trip", "SELECT n_name AS name, COUNT(*) * 3 AS n FROM nation GROUP BY n_name")
def round_trips(spark, sf):
    """CSV, JSON and ORC written to the shared folder and read back."""
    import uuid

    from ..sources.shared import shared_dir

    df, out = _t(spark, sf, "nation"), []
    for kind in ("csv", "json", "orc"):
        path = f"{shared_dir(spark)}/{kind}-{uuid.uuid4().hex}"
        df.write.format(kind).save(path)
        out.append(spark.read.format(kind).schema(df.schema).load(path))
    return reduce(DataFrame.unionByName, out).groupBy(F.col("n_name").alias("name")).agg(F.count("*").alias("n"))
