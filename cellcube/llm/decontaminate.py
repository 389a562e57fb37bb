"""Benchmark decontamination with one Aho-Corasick automaton.

Normalisation works on UTF-8 bytes: A-Z become lower case, every other ASCII
byte that is not a digit or a letter becomes a space, bytes from 0x80 stay.
A window is ``width`` consecutive words of a test item (a shorter item is one
window).  All windows become patterns `` w1 w2 ... wn `` of one automaton, and
each text is scanned once.  Words that any occurrence covers are *hit*; their
offsets are mapped back to characters of the original text.  Test items of more
than ``ITEM_BYTES`` are dealt into parts of about that size by a hash of their
text, each with an automaton of its own, so that memory stays bounded; hit words
and items of the parts are united.

Defined cases: null and empty texts have no words; items without words have
no window; items without an id are left out; repeated items share windows and are all reported; overlapping
occurrences count each word once; an empty benchmark marks nothing; repeated
rows give repeated results, other columns pass by.
"""

from __future__ import annotations

import hashlib
import re
from bisect import bisect_left

import ahocorasick
import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import cut, slices

#: Words of lower-cased bytes.
WORD = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
_FOLD = bytes(c + 32 if 65 <= c <= 90 else c if c >= 128 or 48 <= c <= 57 or 97 <= c <= 122 else 32 for c in range(256))
#: Bytes of test items in one automaton (its windows take some 30 times as much), which travels to every task.
ITEM_BYTES = 8 << 20
_WORDS, _RANGES, _ITEMS = "__n_words", "__hit_ranges", "__hit_items"
_built: dict[str, tuple] = {}


def fold(text: str) -> list[bytes]:
    return text.encode("utf-8", "surrogatepass").translate(_FOLD).split()


def windows(text: str | None, width: int) -> set[bytes]:
    words = fold(text or "")
    if not words:
        return set()
    return {b" ".join(words[i : i + width]) for i in range(max(1, len(words) - width + 1))}


def _automaton(patterns: dict[bytes, tuple[str, ...]]) -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for pattern, items in patterns.items():
        found.add_word(f" {pattern.decode('latin-1')} ", (pattern.count(b" ") + 1, items))
    found.make_automaton()
    return found


def scan(text: str | None, automaton) -> tuple[int, list[tuple[int, int]], set[str]]:
    """(number of words, hit word ranges as half-open merged intervals, item ids)."""
    words = fold(text or "")
    if not words or not len(automaton):
        return len(words), [], set()
    line = f" {b' '.join(words).decode('latin-1')} "
    ranges, items, starts = [], set(), None
    for end, (n, ids) in automaton.iter(line):
        if starts is None:
            starts, at = [], 1
            for w in words:
                starts.append(at)
                at += len(w) + 1
        last = bisect_left(starts, end)  # the first word that starts at or after the closing space
        items.update(ids)
        ranges.append((last - n, last))
    return len(words), _united(ranges, []), items


def char_spans(text: str, ranges: list[tuple[int, int]]) -> list[tuple[int, int]]:
    """Word ranges as character offsets [start, end) of the original text."""
    if not ranges:
        return []
    raw = text.encode("utf-8", "surrogatepass")
    words = [m.span() for m in WORD.finditer(raw.lower())]
    # characters before each byte: those that do not continue one
    chars = np.concatenate([[0], np.cumsum((np.frombuffer(raw, np.uint8) & 0xC0) != 0x80)])
    return [(int(chars[words[a][0]]), int(chars[words[b - 1][1]])) for a, b in ranges]


def item_patterns(benchmark: DataFrame, id_col: str, text_col: str, width: int) -> dict[bytes, tuple[str, ...]]:
    owners: dict[bytes, set[str]] = {}
    for item, text in benchmark.filter(F.col(id_col).isNotNull()).select(F.col(id_col).cast("string"), text_col).toLocalIterator():
        for w in windows(text, width):
            owners.setdefault(w, set()).add(item)
    return {w: tuple(sorted(ids)) for w, ids in owners.items()}


def _parts(benchmark: DataFrame, text_col: str) -> list[DataFrame]:
    """The test items in parts of about ITEM_BYTES."""
    size = benchmark.agg(F.sum(F.octet_length(text_col))).first()[0] or 0
    n = max(1, -(-size // ITEM_BYTES))
    return [benchmark] if n == 1 else [benchmark.filter(F.pmod(F.xxhash64(text_col), F.lit(n)) == p) for p in range(n)]


def _united(a: list[tuple[int, int]], b: list[tuple[int, int]]) -> list[tuple[int, int]]:
    merged: list[tuple[int, int]] = []
    for x, y in sorted([*a, *b]):
        if merged and x <= merged[-1][1]:
            merged[-1] = (merged[-1][0], max(y, merged[-1][1]))
        else:
            merged.append((x, y))
    return merged


def scanned(df: DataFrame, benchmark: DataFrame, *, text: str, item_id: str, item_text: str, width: int) -> DataFrame:
    """All columns of ``df`` with the number of words, the hit word ranges (flat: start, end, ...) and the item ids."""
    ranges_type, items_type = pa.list_(pa.int64()), pa.list_(pa.string())
    for k, part in enumerate(_parts(benchmark, item_text)):
        patterns = df.sparkSession.sparkContext.broadcast(item_patterns(part, item_id, item_text, width))
        tag = hashlib.sha1(repr(sorted(patterns.value.items())).encode()).hexdigest()

        def run(batches, k=k, patterns=patterns, tag=tag):
            if tag not in _built:
                _built.clear()
                _built[tag] = _automaton(patterns.value)
            for b in (x for whole in batches for x in slices(whole, text)):
                column = lambda name, b=b: b.column(b.schema.get_field_index(name))
                rows = [scan(t, _built[tag]) for t in column(text).to_pylist()]
                if k:
                    old = zip(column(_RANGES).to_pylist(), column(_ITEMS).to_pylist(), strict=True)
                    rows = [(n, _united(r, list(zip(o[::2], o[1::2], strict=True))), items | set(i)) for (n, r, items), (o, i) in zip(rows, old, strict=True)]
                made = [pa.array([n for n, _, _ in rows], pa.int64()), pa.array([[x for ab in r for x in ab] for _, r, _ in rows], ranges_type), pa.array([sorted(i) for _, _, i in rows], items_type)]
                own = [c for c in b.schema.names if c not in (_WORDS, _RANGES, _ITEMS)]
                yield pa.RecordBatch.from_arrays([*map(column, own), *made], [*own, _WORDS, _RANGES, _ITEMS])

        own = [f for f in df.schema.fields if f.name not in (_WORDS, _RANGES, _ITEMS)]
        schema = T.StructType([*own, T.StructField(_WORDS, T.LongType()), T.StructField(_RANGES, T.ArrayType(T.LongType())), T.StructField(_ITEMS, T.ArrayType(T.StringType()))])
        # one automaton at a time: the scan of a part ends before the next one begins
        df = cut(df, "scanned").mapInArrow(run, schema) if k else df.mapInArrow(run, schema)
    return df


def _hits() -> Column:
    """Starts and ends alternate: x - a leaves end - start + what was there."""
    return F.expr(f"aggregate({_RANGES}, 0L, (a, x) -> x - a)")


def find_contamination(docs: DataFrame, benchmark: DataFrame, *, doc_id: str = "doc_id", text: str = "text", item_id: str = "item_id", item_text: str = "text", width: int = 10) -> DataFrame:
    """Per document: n_words, n_hit, items (sorted ids), spans (character offsets of hit stretches)."""
    found = scanned(docs.select(doc_id, F.col(text).alias("text")), benchmark, text="text", item_id=item_id, item_text=item_text, width=width)

    def spans(texts, ranges):
        return [[{"start": a, "end": b} for a, b in char_spans(t or "", list(zip(r[::2], r[1::2], strict=True)))] for t, r in zip(texts, ranges, strict=True)]

    @F.pandas_udf("array<struct<start:bigint,end:bigint>>")
    def located(texts: pd.Series, ranges: pd.Series) -> pd.Series:
        return pd.Series(spans(texts, [list(r) for r in ranges]))

    return found.select(doc_id, F.col(_WORDS).alias("n_words"), _hits().alias("n_hit"), F.col(_ITEMS).alias("items"), located("text", _RANGES).alias("spans"))


def digest(found: DataFrame) -> DataFrame:
    """The report of the query: counts and the digest of the item ids."""
    return found.select(
        "doc_id", "n_words", "n_hit", F.size("items").cast("bigint").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.col("n_hit") > 0).alias("contaminated"),
    )


def drop_contaminated(docs: DataFrame, benchmark: DataFrame, *, width: int = 10, most_hit: float = 0.0) -> DataFrame:
    """Documents (all columns, rows and repeats as they are) whose share of hit words is at most ``most_hit``."""
    found = scanned(docs, benchmark, text="text", item_id="item_id", item_text="text", width=width)
    return found.filter(_hits() <= most_hit * F.col(_WORDS)).select(*[F.col(f"`{c}`") for c in docs.columns])
