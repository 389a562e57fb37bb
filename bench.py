"""Headline timings: builds, queries and maintenance of the bounded store beside the full class store.

Prints one JSON line.  Every value is measured from materialized inputs; the
stores are built anew in each run.
"""

from __future__ import annotations

import json
import os
import time

from pyspark.sql import SparkSession


#: Base rows of each store (the size at which storage was reported), held-out rows of the timed insertion, and the
#: seconds after which no further store is begun (what was measured is printed).
ROWS, NEXT_ROWS, BUDGET_S = 20_000, 2_000, 300


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = (
        SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "12g")
        .config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    )
    spark.sparkContext.setLogLevel("ERROR")
    from cellcube import experiments as e
    from cellcube.functions.measures import storage_units, timed
    from cellcube.operators import evolve, maintain
    from cellcube.plans.spec import dictionary
    from cellcube.sources.shared import cut
    from pyspark.sql import functions as F

    timed(lambda: spark.range(1000))
    q: dict[str, float] = {}
    counts: dict[str, int] = {}
    began = time.perf_counter()
    spent = lambda: time.perf_counter() - began > BUDGET_S
    # a small store through all steps first, so that no measured one pays for compiling
    small = e.built(spark, sf, "zipf", 2, "any", 500)
    timed(lambda: e.point_queries(small, 50))
    timed(lambda: e.range_queries(small, 50))
    stores = [("bounded_any_cap2", 2, "any"), ("class_store", 1, "any")]
    for data in ("zipf", "weather"):
        stores.reverse()  # either store comes first once
        batch = e.cube_of(data, NEXT_ROWS, ROWS)
        for label, cap, drillable in stores:
            if spent():
                break
            name, at = f"{data}_{label}", time.perf_counter()
            store = e.built(spark, sf, data, cap, drillable, ROWS)
            q[f"build_{name}"] = time.perf_counter() - at
            counts[f"kept_{name}"] = storage_units(store)
            q[f"point_1000_{name}"] = timed(lambda s=store: e.point_queries(s))
            q[f"range_1000_{name}"] = timed(lambda s=store: e.range_queries(s))
            changed = cut(store.tuples.orderBy(F.xxhash64(*store.spec.keys), *store.spec.keys).limit(ROWS // 4).select(*store.spec.keys, *store.spec.states))
            q[f"update_route_{name}"] = timed(lambda s=store, c=changed: maintain.batch_update(s, c, "route"))
            if not spent():
                q[f"update_feeds_{name}"] = timed(lambda s=store, c=changed: maintain.batch_update(s, c))
            if not spent():
                new, at = cut(batch.base(spark, sf)), time.perf_counter()
                evolve.insert(store, new, dictionary(new, store.spec))
                q[f"insert_{NEXT_ROWS}_{name}"] = time.perf_counter() - at
    out = {"metric": "cube_build_query_update_total", "value": round(sum(q.values()), 3), "unit": "sec", "queries": {k: round(v, 3) for k, v in q.items()}, "kept": counts, "sf": os.path.basename(sf.rstrip("/"))}
    print(json.dumps(out))


if __name__ == "__main__":
    main()
