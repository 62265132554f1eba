"""Registered queries of the corpus operators, each over its whole table, and their SQL where SQL can express them."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bpe, cotrain, counts, exact, forest, html, lines, near, packing, pipeline, suffixes
from .common import table


def _vocabulary(name: str) -> str:
    from sessionsim import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = lines.substring_dedup(table(spark, sf_dir, "documents"))
    gone = F.aggregate("removed", F.lit(0).cast("bigint"), lambda s, x: s + x["stop"] - x["start"])
    spans = F.array_join(F.transform("removed", lambda s: F.concat_ws("-", s["start"].cast("string"), s["stop"].cast("string"))), " ")
    return found.select("doc_id", "text", F.size("removed").cast("bigint").alias("n_removed"), gone.alias("removed_chars"), spans.alias("removed_spans"))


def op2_main_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html.extract(table(spark, sf_dir, "pages"))


def op3_bpe_round_trip(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digests(table(spark, sf_dir, "documents"), _vocabulary("byte_bpe_50k.json"))


def op4_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = suffixes.removed_spans(table(spark, sf_dir, "documents"), length=50)
    removed = F.col("n_bytes") - F.octet_length("kept")
    return found.select("doc_id", "n_bytes", removed.cast("bigint").alias("n_removed"), F.size("removed").cast("bigint").alias("n_spans"), F.sha2("kept", 256).alias("kept_sha256"))


def op5_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact.exact_dedup(table(spark, sf_dir, "documents"), keep="largest")


def op6_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return counts.count_tokens(table(spark, sf_dir, "documents"), _vocabulary("byte_bpe_50k.json"), limit=1024)


def op7_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near.near_duplicates(table(spark, sf_dir, "documents"))


def op8_nearest(spark: SparkSession, sf_dir: str) -> DataFrame:
    return forest.nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 50 == 0, k=5)


def op9_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return cotrain.classify(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"), _vocabulary("word_bpe_49k.json"), window=2048, end_id=1)


QUERIES = {
    f.__name__: f
    for f in (
        op1_substring_dedup, op2_main_text, op3_bpe_round_trip, op4_suffix_dedup, op5_exact_dedup,
        op6_token_counts, op7_near_dedup, op8_nearest, op9_quality, op10_packing,
    )
} | {"pipeline": pipeline.run}

SQL = {
    "op1_substring_dedup": """
        WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
             p AS (SELECT doc_id, regexp_extract(text, '^[\\x20\\x09-\\x0D]*') AS head, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+[\\x20\\x09-\\x0D]*') AS parts FROM d),
             u AS (SELECT doc_id, length(head) AS lead, unnest(parts) AS part, unnest(range(1, len(parts) + 1)) AS pos FROM p),
             w AS (SELECT doc_id, pos, part, lower(regexp_extract(part, '^[^\\x20\\x09-\\x0D]+')) AS word, lead + sum(length(part)) OVER (PARTITION BY doc_id ORDER BY pos) - length(part) AS start,
                          sum(length(part) - length(replace(part, chr(10), ''))) OVER (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS line FROM u),
             l AS (SELECT doc_id, coalesce(line, 0) AS line, string_agg(word, ' ' ORDER BY pos) AS norm, count(*) AS n, min(pos) AS head_pos FROM w GROUP BY 1, 2),
             e AS (SELECT *, row_number() OVER (PARTITION BY norm ORDER BY doc_id, head_pos) > 1 AS again FROM l),
             i AS (SELECT *, row_number() OVER (PARTITION BY doc_id ORDER BY head_pos) - row_number() OVER (PARTITION BY doc_id, again ORDER BY head_pos) AS island FROM e),
             r AS (SELECT doc_id, line, again AND sum(n) OVER (PARTITION BY doc_id, again, island) >= 25 AS gone FROM i),
             x AS (SELECT doc_id, pos, list(word) OVER f AS words FROM w WINDOW f AS (PARTITION BY doc_id ORDER BY pos ROWS BETWEEN CURRENT ROW AND 49 FOLLOWING)),
             y AS (SELECT doc_id, pos, md5(array_to_string(words, ' ')) AS h FROM x WHERE len(words) = 50),
             z AS (SELECT doc_id, pos, min(doc_id) OVER (PARTITION BY h) < doc_id AS held FROM y),
             c AS (SELECT w.*, r.gone OR coalesce(bool_or(z.held) OVER (PARTITION BY w.doc_id ORDER BY w.pos ROWS BETWEEN 49 PRECEDING AND CURRENT ROW), false) AS gone
                   FROM w JOIN r ON r.doc_id = w.doc_id AND r.line = coalesce(w.line, 0) LEFT JOIN z ON z.doc_id = w.doc_id AND z.pos = w.pos),
             g AS (SELECT *, pos - row_number() OVER (PARTITION BY doc_id, gone ORDER BY pos) AS span FROM c),
             s AS (SELECT doc_id, min(start)::BIGINT AS a, max(start + length(part))::BIGINT AS b FROM g WHERE gone GROUP BY doc_id, span),
             t AS (SELECT doc_id, count(*) AS n_removed, sum(b - a)::BIGINT AS removed_chars, string_agg(a::VARCHAR || '-' || b::VARCHAR, ' ' ORDER BY a) AS removed_spans FROM s GROUP BY doc_id),
             k AS (SELECT doc_id, string_agg(part, '' ORDER BY pos) FILTER (WHERE NOT gone) AS kept FROM g GROUP BY doc_id)
        SELECT p.doc_id, p.head || coalesce(k.kept, '') AS text, coalesce(n_removed, 0) AS n_removed, coalesce(removed_chars, 0) AS removed_chars, coalesce(removed_spans, '') AS removed_spans
        FROM p LEFT JOIN k USING (doc_id) LEFT JOIN t USING (doc_id)
    """,
    "op5_exact_dedup": """
        WITH t AS (SELECT doc_id, coalesce(text, '') AS text FROM documents),
             g AS (SELECT text, max(doc_id) AS keep_id, count(*) AS group_size FROM t GROUP BY text)
        SELECT t.doc_id, g.keep_id, g.group_size, t.doc_id IS NOT DISTINCT FROM g.keep_id AS kept, sha256(t.text) AS text_sha256
        FROM t JOIN g ON t.text = g.text
    """,
}
