"""Queries of this subpackage, by name; each runs over its whole table."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from . import decontaminate, html_template, language, lines, minhash, neighbours, quality_rules, subword, toxicity, warc
from .common import table

#: Where the public tokenizer files lie; a parameter of the encoding query.
TOKENIZER = "/opt/tokenizers/piece_bpe_32k.model"
#: Small enough that the longer pages really are split.
SEGMENT_BYTES = 8192


def op1_minhash_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents"))


def op2_neighbour_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return neighbours.score(docs, neighbours.learn(docs, table(spark, sf_dir, "labels")))


def op3_language_centroids(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return language.predict(docs, language.learn(docs))


def op4_compression_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return toxicity.score(docs, toxicity.learn(docs, table(spark, sf_dir, "labels")))


def op5_fuzzy_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return lines.keep_first_lines(table(spark, sf_dir, "documents")).select("doc_id", "n_lines", "n_removed", "text")


def op6_subword_encoding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return subword.encode_texts(table(spark, sf_dir, "documents"), TOKENIZER)


def op7_template_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_template.extract(table(spark, sf_dir, "pages"))


def op8_warc_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return warc.round_trip(table(spark, sf_dir, "pages"), segment=SEGMENT_BYTES)


def op9_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return quality_rules.judge(docs, lists=quality_rules.common_words(docs)).drop("chars_distance", "common_distance")


def op10_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate.digest(decontaminate.find_contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark")))


_ALL = (op1_minhash_near_dedup, op2_neighbour_quality, op3_language_centroids, op4_compression_toxicity, op5_fuzzy_line_dedup, op6_subword_encoding, op7_template_extraction, op8_warc_round_trip, op9_quality_rules, op10_decontamination)
QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {f.__name__: f for f in _ALL}
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_WORDS = f"regexp_extract_all(translate(COALESCE(text, ''), '{_UPPER}', '{_LOWER}'), '[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+')"
#: Jensen-Shannon distance of two columns of shares, over the bins of one document and kind.
_TERM = "CASE WHEN {0} > 0 THEN 0.5 * {0} * log2(2 * {0} / ({0} + {1})) ELSE 0 END"
_JS = f"sqrt(greatest(0, SUM({_TERM.format('p', 'q')} + {_TERM.format('q', 'p')})))"
ORACLE_SQL: dict[str, str] = {
    "op9_quality_rules": f"""
        WITH d AS MATERIALIZED (SELECT doc_id, lang, COALESCE(text, '') AS t, regexp_extract_all(COALESCE(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
             win AS (SELECT doc_id, i, array_to_string(w[i:i + 2], ' ') AS win FROM (SELECT *, UNNEST(range(1, len(w) - 1)) AS i FROM d)),
             rep AS (SELECT doc_id, COUNT(DISTINCT place) AS n FROM (SELECT doc_id, UNNEST([i, i + 1, i + 2]) AS place FROM (SELECT *, COUNT(*) OVER (PARTITION BY doc_id, win) AS c FROM win) WHERE c > 1) GROUP BY doc_id),
             dup AS (SELECT doc_id, COUNT(*) - COUNT(DISTINCT line) AS n FROM (SELECT doc_id, UNNEST(string_split(t, chr(10))) AS line FROM d) WHERE regexp_matches(line, '[^\\x20\\x09-\\x0D]') GROUP BY doc_id),
             b0 AS (SELECT d.*, len(w) AS n_words, length(array_to_string(w, '')) AS word_chars, length(regexp_replace(t, '[^#*$%&|<>]+', '', 'g')) AS n_symbols,
                           COALESCE(dup.n, 0) AS n_dup_lines, COALESCE(rep.n, 0) AS n_repeat_words FROM d LEFT JOIN rep USING (doc_id) LEFT JOIN dup USING (doc_id)),
             b AS MATERIALIZED (SELECT *, n_words < 50 OR 100 * n_repeat_words > 50 * n_words AS base_failed, n_words >= 100 AS guarded FROM b0),
             df AS (SELECT lang, word, COUNT(DISTINCT doc_id) AS n FROM (SELECT lang, doc_id, UNNEST(w) AS word FROM b WHERE guarded AND lang IS NOT NULL) GROUP BY ALL),
             top AS MATERIALIZED (SELECT lang, word FROM df QUALIFY ROW_NUMBER() OVER (PARTITION BY lang ORDER BY n DESC, word) <= {quality_rules.WORDS}),
             n AS MATERIALIZED (SELECT doc_id, word, COUNT(*) AS c FROM (SELECT doc_id, UNNEST(w) AS word FROM b WHERE guarded) WHERE word IN (SELECT word FROM top) GROUP BY ALL),
             bins AS (SELECT 'own' AS kind, lang, word FROM top UNION ALL SELECT 'any', l, word FROM (SELECT DISTINCT word FROM top), (SELECT DISTINCT lang AS l FROM b)),
             hit AS (SELECT b.doc_id, b.lang, b.base_failed, kind, bins.word AS bin, COALESCE(n.c, 0) / b.n_words AS p FROM b JOIN bins ON b.lang IS NOT DISTINCT FROM bins.lang LEFT JOIN n ON n.doc_id = b.doc_id AND n.word = bins.word WHERE guarded),
             cls AS (SELECT doc_id, lang, base_failed, length(t) AS total, length(t) - word_chars AS c1, length(regexp_replace(t, '[^A-Z]+', '', 'g')) AS c2, length(regexp_replace(t, '[^0-9]+', '', 'g')) AS c3, n_symbols AS c4,
                            length(regexp_replace(t, '[\\x00-\\x20A-Za-z0-9\\x7F#*$%&|<>]|[^\\x00-\\x7F]', '', 'g')) AS c5 FROM b WHERE guarded),
             hist AS MATERIALIZED (SELECT * FROM hit UNION ALL SELECT doc_id, lang, base_failed, kind, '', 1 - SUM(p) FROM hit GROUP BY doc_id, lang, base_failed, kind UNION ALL
                      SELECT doc_id, lang, base_failed, 'chars', CAST(x.i AS VARCHAR), x.c / total FROM (SELECT *, UNNEST([{{'i': 1, 'c': c1}}, {{'i': 2, 'c': c2}}, {{'i': 3, 'c': c3}}, {{'i': 4, 'c': c4}}, {{'i': 5, 'c': c5}}, {{'i': 6, 'c': total - c1 - c2 - c3 - c4 - c5}}]) AS x FROM cls)),
             ref AS MATERIALIZED (SELECT kind, lang, bin, AVG(p) AS q FROM hist WHERE NOT base_failed GROUP BY kind, lang, bin),
             pooled AS (SELECT kind, bin, AVG(p) AS q FROM hist WHERE NOT base_failed AND kind <> 'own' GROUP BY kind, bin),
             has AS (SELECT DISTINCT lang FROM ref WHERE lang IS NOT NULL),
             own AS (SELECT h.doc_id, h.kind, h.p, COALESCE(r.q, o.q) AS q FROM hist h LEFT JOIN ref r ON r.kind = h.kind AND r.lang = h.lang AND r.bin = h.bin LEFT JOIN pooled o ON o.kind = h.kind AND o.bin = h.bin
                      WHERE h.kind = 'chars' OR (h.kind = 'own' AND h.lang IN (SELECT lang FROM has))),
             other AS (SELECT h.doc_id, r.lang, {_JS} AS distance FROM hist h JOIN ref r ON r.kind = 'any' AND r.bin = h.bin AND r.lang IS NOT NULL
                       WHERE h.kind = 'any' AND (h.lang IS NULL OR h.lang NOT IN (SELECT lang FROM has)) GROUP BY h.doc_id, r.lang),
             far AS (SELECT doc_id, kind, {_JS} AS distance FROM own GROUP BY doc_id, kind UNION ALL SELECT doc_id, 'any', MIN(distance) FROM other GROUP BY doc_id),
             bad AS (SELECT DISTINCT doc_id FROM far WHERE distance > CASE kind WHEN 'chars' THEN 0.22 ELSE 0.25 END)
        SELECT doc_id, n_words, CAST(word_chars AS BIGINT) AS word_chars, CAST(n_symbols AS BIGINT) AS n_symbols, n_dup_lines, n_repeat_words, base_failed,
               NOT base_failed AND doc_id NOT IN (SELECT doc_id FROM bad) AS kept FROM b""",
    "op8_warc_round_trip": """
        WITH p AS (SELECT page_id, strlen(COALESCE(html, '')) AS n, sha1(COALESCE(html, '')) AS d FROM pages),
             t AS (SELECT d, MAX(page_id) AS stored FROM p WHERE n >= 1000 GROUP BY d)
        SELECT page_id, CAST(n AS BIGINT) AS payload_bytes, d AS payload_digest,
               CASE WHEN n >= 1000 AND page_id <> stored THEN 'revisit' ELSE 'response' END AS record_type,
               CASE WHEN n >= 1000 AND page_id <> stored THEN stored END AS refers_to, CAST(NULL AS VARCHAR) AS problem
        FROM p LEFT JOIN t USING (d)""",
    "op10_decontamination": f"""
        WITH i AS (SELECT CAST(item_id AS VARCHAR) AS item, {_WORDS} AS w FROM benchmark),
             iw AS (SELECT DISTINCT item, LEAST(10, len(w)) AS k, UNNEST(list_transform(range(1, GREATEST(len(w) - 10, 0) + 2), lambda a: array_to_string(w[a:a + LEAST(10, len(w)) - 1], ' '))) AS win FROM i WHERE len(w) > 0),
             d AS (SELECT doc_id, {_WORDS} AS w FROM documents),
             dw AS (SELECT doc_id, k, UNNEST(range(1, len(w) - k + 2)) AS a, UNNEST(list_transform(range(1, len(w) - k + 2), lambda a: array_to_string(w[a:a + k - 1], ' '))) AS win FROM d, (SELECT DISTINCT k FROM iw) WHERE len(w) >= k),
             hit AS (SELECT dw.doc_id, dw.k, dw.a, iw.item FROM dw JOIN iw ON dw.k = iw.k AND dw.win = iw.win),
             cover AS (SELECT doc_id, COUNT(DISTINCT place) AS n FROM (SELECT doc_id, UNNEST(range(a, a + k)) AS place FROM hit) GROUP BY doc_id),
             owners AS (SELECT doc_id, COUNT(*) AS n, string_agg(item, ',' ORDER BY item) AS ids FROM (SELECT DISTINCT doc_id, item FROM hit) GROUP BY doc_id)
        SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, COALESCE(cover.n, 0) AS n_hit, COALESCE(owners.n, 0) AS n_items,
               sha256(COALESCE(ids, '')) AS items_sha256, COALESCE(cover.n, 0) > 0 AS contaminated
        FROM d LEFT JOIN cover ON d.doc_id = cover.doc_id LEFT JOIN owners ON d.doc_id = owners.doc_id""",
}
