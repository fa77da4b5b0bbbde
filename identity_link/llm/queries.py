"""The queries of the training-data operators, by name, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from identity_link.llm import byte_bpe, exact_dedup, html_extract, jaccard_join, language_id, lm_scoring, mpeg_audio, packing, substring_dedup, token_counts


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_html_extract(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_extract.extract(_table(spark, sf_dir, "pages"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.deduplicate(_table(spark, sf_dir, "documents"), keep_text=False)


def op3_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_bpe.encode_table(_table(spark, sf_dir, "documents"), keep_ids=False)


def op4_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_tokens(_table(spark, sf_dir, "documents"))


def op5_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(_table(spark, sf_dir, "documents"))


def op6_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = lm_scoring.score(_table(spark, sf_dir, "documents"), _table(spark, sf_dir, "labels"))
    return out.select("doc_id", "n_events", *(F.round(c, 6).alias(c) for c in ("h_target", "h_background", "score")))


def op7_media_columns(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mpeg_audio.read_media(mpeg_audio.with_media(_table(spark, sf_dir, "documents")))


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.deduplicate(_table(spark, sf_dir, "documents"))


def op9_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.link(_table(spark, sf_dir, "documents")).drop("text_hash")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    model = language_id.train(docs.where(~language_id.held_out() & F.col("doc_id").isNotNull()))
    return language_id.predict(docs, model)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f for f in (op1_html_extract, op2_substring_dedup, op3_byte_bpe, op4_token_counts, op5_packing, op6_lm_scoring, op7_media_columns, op8_exact_dedup, op9_jaccard_join, op10_language_id)
}

ORACLES: dict[str, str] = {
    "op2_substring_dedup": r"""
        WITH words AS (SELECT doc_id, coalesce(regexp_extract_all(text, '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
        windows AS (SELECT doc_id, ws[i:i + 12] AS g, i FROM (SELECT doc_id, ws, unnest(range(1, len(ws) - 11)) AS i FROM words)),
        firsts AS (SELECT g, min(doc_id) AS low FROM windows GROUP BY g),
        gone AS (SELECT doc_id, list_distinct(flatten(list(range(i, i + 13)))) AS spots FROM windows JOIN firsts USING (g) WHERE low < doc_id GROUP BY doc_id)
        SELECT doc_id, len(ws)::BIGINT AS n_words, coalesce(len(spots), 0)::BIGINT AS n_removed,
               sha256(coalesce(array_to_string(CASE WHEN spots IS NULL THEN ws ELSE list_filter(ws, lambda w, i: NOT list_contains(spots, i)) END, ' '), '')) AS kept_sha256
        FROM words LEFT JOIN gone USING (doc_id)
    """,
    "op9_jaccard_join": r"""
        WITH RECURSIVE words AS (SELECT doc_id, coalesce(regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+'), []) AS ws FROM documents),
        shingles AS (SELECT DISTINCT doc_id, array_to_string(ws[i:i + 4], ' ') AS s FROM (SELECT doc_id, ws, unnest(range(1, greatest(len(ws) - 3, 2))) AS i FROM words WHERE len(ws) > 0)),
        sizes AS (SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id),
        shared AS (SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS k FROM shingles x JOIN shingles y ON x.s = y.s AND x.doc_id < y.doc_id GROUP BY 1, 2),
        links AS (SELECT a, b FROM shared JOIN sizes m ON m.doc_id = a JOIN sizes n ON n.doc_id = b WHERE 100 * k >= 75 * (m.n + n.n - k)),
        both_ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
        reached(a, b) AS (SELECT a, b FROM both_ways UNION SELECT r.a, l.b FROM reached r JOIN both_ways l ON r.b = l.a),
        low AS (SELECT a, min(b) AS b FROM reached GROUP BY a)
        SELECT w.doc_id, coalesce(n, 0)::BIGINT AS n_shingles, least(w.doc_id, coalesce(low.b, w.doc_id)) AS component_id
        FROM words w LEFT JOIN sizes USING (doc_id) LEFT JOIN low ON low.a = w.doc_id
    """,
    "op6_lm_scoring": r"""
        WITH good AS (SELECT DISTINCT doc_id FROM labels WHERE quality = 1 AND doc_id IS NOT NULL),
        words AS (SELECT doc_id, regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS ws FROM documents),
        seqs AS (SELECT doc_id, list_append(ws, ' end') AS after, list_prepend(' start', ws) AS before FROM words WHERE len(ws) > 0),
        ev AS (SELECT doc_id, unnest(before) AS h, unnest(after) AS w, doc_id IN (SELECT doc_id FROM good) AS g FROM seqs),
        one AS (SELECT w, count(*) AS nb, count(*) FILTER (g) AS nt FROM ev GROUP BY w),
        two AS (SELECT h, w, count(*) AS nb, count(*) FILTER (g) AS nt FROM ev GROUP BY h, w),
        tot AS (SELECT count(*) AS v, sum(nb) AS nb, sum(nt) AS nt FROM one),
        p AS (
            SELECT ev.doc_id,
                   CASE WHEN hist.nt > 0 THEN 0.6::DOUBLE * two.nt / hist.nt + 0.4::DOUBLE * (one.nt + 0.1::DOUBLE) / (tot.nt + 0.1::DOUBLE * tot.v) ELSE (one.nt + 0.1::DOUBLE) / (tot.nt + 0.1::DOUBLE * tot.v) END AS pt,
                   CASE WHEN hist.nb > 0 THEN 0.6::DOUBLE * two.nb / hist.nb + 0.4::DOUBLE * (one.nb + 0.1::DOUBLE) / (tot.nb + 0.1::DOUBLE * tot.v) ELSE (one.nb + 0.1::DOUBLE) / (tot.nb + 0.1::DOUBLE * tot.v) END AS pb
            FROM ev JOIN one ON ev.w = one.w JOIN two ON ev.h = two.h AND ev.w = two.w
            JOIN one hist ON hist.w = CASE WHEN ev.h = ' start' THEN ' end' ELSE ev.h END CROSS JOIN tot),
        s AS (SELECT doc_id, count(*) AS n, avg(-ln(pt)) AS ht, avg(-ln(pb)) AS hb FROM p GROUP BY doc_id)
        SELECT d.doc_id, coalesce(n, 0)::BIGINT AS n_events, round(coalesce(ht, 0), 6) AS h_target, round(coalesce(hb, 0), 6) AS h_background, round(coalesce(ht - hb, 0), 6) AS score
        FROM documents d LEFT JOIN s USING (doc_id)
    """,
    "op8_exact_dedup": r"""
        WITH n AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS norm FROM documents)
        SELECT doc_id, min(doc_id) OVER g AS keep_id, count(*) OVER g AS group_size,
               doc_id = min(doc_id) OVER g AS kept, sha256(norm) AS text_sha256
        FROM n WINDOW g AS (PARTITION BY norm)
    """,
}
