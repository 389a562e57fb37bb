"""Quality rules: base counts and the divergence of two histograms from language references.

DataFrame functions only.  Two histograms describe a text: character classes
(white space, A-Z, digits, marks of ``SIGNS``, other ASCII punctuation, the
rest) and the common words of its language (one bin each, one for all other
words; without a listed language, the words of all lists).  The common words
are given, or derived: those in most documents of a language.  References are the mean
histograms, as shares, of all documents of a language that pass the base rules
and the length guard.  A document is kept when it passes the base rules and,
if it is long enough for a histogram to mean something, both Jensen-Shannon
distances to its reference are within limits.

Defined cases: null or blank texts have no words and fail the base rules; a
language without reference (or null) is compared with the character classes of
all documents and with the nearest listed language; an unlisted language with
its own documents over the words of all lists; an empty table gives an empty table; extra columns are ignored,
repeated rows give repeated results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import cut

SPACE = r"[\x20\x09-\x0D]"
SIGNS = "#*$%&|<>"
#: Frequent function words, for corpora too small to derive them from.
COMMON_WORDS = {
    "de": ["der", "die", "das", "und", "in", "zu", "den", "ist", "von", "des"],
    "en": ["the", "of", "and", "to", "in", "a", "is", "that", "for", "it"],
    "es": ["de", "la", "que", "el", "en", "y", "los", "se", "del", "las"],
    "fr": ["de", "la", "le", "et", "les", "des", "en", "un", "une", "que"],
}
#: Common words of a language, and languages (those whose first word is in most documents) with a list of their own.
WORDS, LANGUAGES = 10, 200


def common_words(docs: DataFrame, *, lang: str = "lang", text: str = "text", guard: int = 100, words: int = WORDS, languages: int = LANGUAGES) -> dict[str, list[str]]:
    """For each language the words that occur in most of its documents of at least ``guard`` words (ties: the smaller word).

    Documents count once a word, so neither a very long text nor one that repeats itself decides.  At most
    ``languages`` times ``words`` words reach the driver; further languages are unlisted.
    """
    own = docs.filter(F.col(lang).isNotNull()).select(F.col(lang).alias("lang"), F.array_remove(F.split(F.coalesce(F.col(text), F.lit("")), SPACE + "+"), "").alias("w"))
    own = own.filter(F.size("w") >= guard)
    counts = own.select("lang", F.explode(F.array_distinct("w")).alias("word")).groupBy("lang", "word").agg(F.count("*").alias("n"))
    # expanding windows: each task passes on the first few words of a language before the shuffle
    order = Window.partitionBy("lang").orderBy(F.desc("n"), "word").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    top = counts.withColumn("rank", F.row_number().over(order)).withColumn("lead", F.first("n").over(order)).filter(F.col("rank") <= words)
    top = top.orderBy(F.desc("lead"), "lang", "rank").limit(languages * words)
    found: dict[str, list[str]] = {}
    for r in top.collect():
        found.setdefault(r["lang"], []).append(r["word"])
    return found


def _with(df: DataFrame, **columns: Column) -> DataFrame:
    """``df`` and further columns, made once a row: a generator keeps them from being written out wherever they are used."""
    return df.select("*", F.inline(F.array(F.struct(*[c.alias(name) for name, c in columns.items()]))))


def _marks(text: Column) -> Column:
    """Characters of SIGNS."""
    return F.length(F.regexp_replace(text, "[^" + SIGNS + "]+", "")).cast("bigint")


def base_counts(docs: DataFrame, *, keys: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """keys, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, and the word array as ``words``."""
    df = docs.select(*keys, F.coalesce(F.col(text), F.lit("")).alias("_t"))
    df = _with(df, words=F.array_remove(F.split("_t", SPACE + "+"), ""), _lines=F.filter(F.split("_t", "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]")))
    df = _with(df, n_words=F.size("words").cast("bigint"), _bits=F.length(F.bin(F.size("words").cast("bigint"))))
    # 3-word windows as long values: hash above, position in the low bits; sorting brings equal windows together
    window = F.expr("CASE WHEN n_words >= 3 THEN transform(sequence(0, CAST(n_words AS INT) - 3), i -> shiftleft(xxhash64(words[i], words[i + 1], words[i + 2]), _bits)) ELSE CAST(array() AS ARRAY<BIGINT>) END")
    df = _with(df, _h=window)
    # most texts have no two windows of one hash: only the others are sorted
    df = _with(df, _w=F.expr("CASE WHEN size(array_distinct(_h)) < size(_h) THEN sort_array(transform(_h, (x, i) -> x | CAST(i AS BIGINT))) ELSE CAST(array() AS ARRAY<BIGINT>) END"))
    # windows beside each other with one hash are equal if their words are
    place = lambda x: f"CAST({x} & (shiftleft(1L, _bits) - 1L) AS INT) + 1"
    same = lambda y: f"shiftright({y}, _bits) = shiftright(x, _bits) AND slice(words, {place(y)}, 3) = slice(words, {place('x')}, 3)"
    twice = F.expr(f"filter(_w, (x, i) -> (i > 0 AND {same('_w[greatest(i, 1) - 1]')}) OR (i < size(_w) - 1 AND {same('_w[least(i, size(_w) - 2) + 1]')}))")
    df = _with(df, _at=twice)
    covered = F.expr("size(array_distinct(flatten(transform(_at, x -> array((x & (shiftleft(1L, _bits) - 1L)), (x & (shiftleft(1L, _bits) - 1L)) + 1L, (x & (shiftleft(1L, _bits) - 1L)) + 2L)))))")
    return df.select(
        *keys, "_t", "words", "n_words", F.length(F.regexp_replace("_t", SPACE + "+", "")).cast("bigint").alias("word_chars"), _marks(F.col("_t")).alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("bigint").alias("n_dup_lines"), covered.cast("bigint").alias("n_repeat_words"),
    )


def _histograms(df: DataFrame, lang: str, lists: dict[str, list[str]]) -> DataFrame:
    every = sorted({w for ws in lists.values() for w in ws})
    codes = "".join(chr(0x4E00 + i) for i in range(len(every)))  # a character for each word, by which it is counted
    kept = lambda pattern: F.length(F.regexp_replace("_t", pattern, "")).cast("double")
    df = _with(df, _m=F.filter("words", lambda w: w.isin(every)))
    code = lambda w: F.substring(F.lit(codes), F.array_position(F.array(*map(F.lit, every)), w).cast("int"), F.lit(1))
    df = _with(df, _codes=F.array_join(F.transform("_m", code), "") if every else F.lit(""), _upper=kept("[^A-Z]+"), _digit=kept("[^0-9]+"), _punct=kept(r"[^!\"'()+,\-./:;=?@\[\\\]^_`{}~]+"))
    total = F.length("_t").cast("double")
    space = total - F.col("word_chars")
    chars = F.array(space, F.col("_upper"), F.col("_digit"), F.col("n_symbols").cast("double"), F.col("_punct"), total - space - F.col("_upper") - F.col("_digit") - F.col("n_symbols") - F.col("_punct"))
    df = _with(df, _n=F.array(*[(F.length("_codes") - F.length(F.replace("_codes", F.lit(c), F.lit("")))).cast("double") for c in codes]).cast("array<double>"))
    # places of the own language's words among all listed ones
    places = F.create_map(*[x for name, ws in lists.items() for x in (F.lit(name), F.array(*[F.lit(every.index(w)) for w in ws]))]) if lists else None
    own = F.try_element_at(places, F.col(lang)) if lists else F.lit(None).cast("array<int>")
    df = _with(df.withColumn("_own", own), _hits=F.expr("transform(_own, i -> _n[i])"))
    rest = lambda hits: F.concat(hits, F.array(F.col("n_words") - F.expr(f"aggregate({hits}, 0D, (a, x) -> a + x)")))
    df = df.withColumn("chars", chars).withColumn("common", rest("_hits")).withColumn("any_common", rest("_n"))
    return df.drop("_m", "_codes", "_n", "_own", "_upper", "_digit", "_punct", "_hits", "_t", "words")


def _share(counts: str) -> Column:
    """Counts as shares of one (all zero: zeros)."""
    return F.expr(f"transform({counts}, x -> x / greatest(aggregate({counts}, 0D, (a, y) -> a + y), 1D))")


def js_distance(p: str | Column, q: str | Column) -> Column:
    """Square root of the Jensen-Shannon divergence (base 2) of two share arrays; null without one of them."""
    term = lambda a, b: F.when(a > 0, a * F.log2(2 * a / (a + b))).otherwise(F.lit(0.0))
    terms = F.zip_with(p, q, lambda a, b: 0.5 * term(a, b) + 0.5 * term(b, a))
    total = F.aggregate(terms, F.lit(0.0), lambda s, x: s + x)
    return F.sqrt(F.when(total < 0, F.lit(0.0)).otherwise(total))


def judge(docs: DataFrame, *, lang: str = "lang", text: str = "text", min_words: int = 50, guard: int = 100, most_chars: float = 0.22, most_common: float = 0.25, lists: dict[str, list[str]] | None = None) -> DataFrame:
    """All base counts, base_failed, the two distances (null below the guard) and kept.

    ``lists``: the common words by language, as ``common_words`` derives them (None: the fixed ones).
    """
    lists = COMMON_WORDS if lists is None else lists
    listed, own_bins = len({w for ws in lists.values() for w in ws}), max(map(len, lists.values()), default=0)
    f = base_counts(docs, keys=("doc_id", lang), text=text)
    f = f.withColumn("base_failed", (F.col("n_words") < min_words) | (100 * F.col("n_repeat_words") > 50 * F.col("n_words")))
    f = cut(_histograms(f, lang, lists), "rules")  # counts of each text, made once for references and verdicts
    kinds = {"c": ("chars", 6), "w": ("common", own_bins + 1), "a": ("any_common", listed + 1)}
    fit = f.filter(~F.col("base_failed") & (F.col("n_words") >= guard)).select(lang, *[_share(h).alias(k) for k, (h, _) in kinds.items()])
    sums = [F.sum(F.get(F.col(k), F.lit(i))).alias(f"{k}{i}") for k, (_, n) in kinds.items() for i in range(n)] + [F.count("*").alias("n")]
    by_lang = fit.groupBy(F.col(lang).alias("_lang")).agg(*sums)
    # a shorter list has no sums at its end
    mean = lambda p: [F.filter(F.array(*[F.col(f"{k}{i}") / F.col("n") for i in range(n)]), lambda x: x.isNotNull()).alias(f"{p}{k}") for k, (_, n) in kinds.items()]
    pooled = by_lang.agg(*[F.sum(c).alias(c) for c in by_lang.columns[1:]]).select(*mean("_p"))  # one row
    # without a language of its own a text is held against every listed one (LANGUAGES at most), and the nearest counts
    # (a language that has documents but no list: against its own mean over the words of all lists)
    means = by_lang.select("_lang", *mean("_r"))
    several = means.filter(F.col("_lang").isin(list(lists))).agg(F.collect_list("_ra").alias("_every"))
    out = f.withColumn("_lang", F.col(lang)).join(means, "_lang", "left").crossJoin(F.broadcast(pooled.crossJoin(several)))
    out = out.withColumn("_by_own", F.col("common").isNotNull() & F.col("_rc").isNotNull())
    own = F.col("_by_own")
    out = out.withColumn("_sc", _share("chars")).withColumn("_sw", F.when(own, _share("common")).otherwise(_share("any_common")))
    nearest = F.array_min(F.transform("_every", lambda q: js_distance("_sw", q)))
    out = out.withColumn("_rc", F.coalesce("_rc", "_pc"))
    common = F.when(own, js_distance("_sw", "_rw")).otherwise(F.coalesce(js_distance("_sw", "_ra"), nearest, js_distance("_sw", "_pa")))
    long_enough = F.col("n_words") >= guard
    out = out.withColumn("chars_distance", F.when(long_enough, js_distance("_sc", "_rc"))).withColumn("common_distance", F.when(long_enough, common))
    fits = F.coalesce(F.col("chars_distance") <= most_chars, F.lit(True)) & F.coalesce(F.col("common_distance") <= most_common, F.lit(True))
    return out.select("doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", (~F.col("base_failed") & fits).alias("kept"), "chars_distance", "common_distance")
