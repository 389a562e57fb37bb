"""Bounded samples of labelled rows for fitting a classifier; nothing else is ever sampled."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def fold_of(col: str, n: int, r: int) -> Column:
    """Whether crc32 of the id as text, modulo n, is r: the held-out fold."""
    return F.crc32(F.col(col).cast("string")) % n == r


def sample_texts(docs: DataFrame, marks: DataFrame, *, most: int, by_class: bool = False) -> list[tuple[str, object]]:
    """Up to ``most`` (text, label) rows of ``docs``, the first in the order of a hash of the id.

    ``marks`` has doc_id and label.  With ``by_class`` the bound holds for each label.  Ids are picked first, from
    two narrow columns; only the picked texts travel to the driver, at most one per id.
    """
    known = marks.filter(F.col("label").isNotNull() & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("label").alias("label"))
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    if by_class:
        labels = [r[0] for r in known.select("label").distinct().orderBy("label").limit(1000).collect()]
        picked = {r[0]: r[1] for x in labels for r in known.filter(F.col("label") == x).orderBy(*order).limit(most).collect()}
    else:
        picked = {r[0]: r[1] for r in known.orderBy(*order).limit(most).collect()}
    if not picked:
        return []
    rows = docs.filter(F.col("doc_id").isin(list(picked))).select("doc_id", F.coalesce("text", F.lit("")).alias("text")).toLocalIterator()
    texts: dict = {}
    for doc_id, text in rows:
        texts.setdefault(doc_id, text)
    return [(texts[i], picked[i]) for i in sorted(texts)]
