"""Queries of the corpus operators, by the names under which they are registered, and their SQL where SQL can express them."""

from __future__ import annotations

import hashlib
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tupleforge.llm.common import table


def op1_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.substring_dedup import remove_repeats

    kept = remove_repeats(table(spark, sf_dir, "documents"))
    return kept.select("doc_id", "n_words", "n_removed", F.sha2("kept_text", 256).alias("kept_sha256"))


#: Every window of every document, its first document, and the words that no repeated window covers.
SQL_SUBSTRING_DEDUP = r"""
WITH t AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+') AS words FROM documents),
windows AS (SELECT doc_id, i, md5(array_to_string(words[i:i + 49], ' ')) AS content FROM (SELECT doc_id, words, unnest(range(1, len(words) - 48)) AS i FROM t)),
firsts AS (SELECT content, min(doc_id) AS first FROM windows GROUP BY content),
gone AS (SELECT DISTINCT doc_id, i + j AS place FROM windows JOIN firsts USING (content), range(50) AS r(j) WHERE first < doc_id),
placed AS (SELECT doc_id, unnest(words) AS word, generate_subscripts(words, 1) AS place FROM t),
kept AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY place) AS text FROM placed ANTI JOIN gone USING (doc_id, place) GROUP BY doc_id)
SELECT doc_id, CAST(len(words) AS BIGINT) AS n_words, CAST(len(words) - coalesce(n, 0) AS BIGINT) AS n_removed, sha256(coalesce(text, '')) AS kept_sha256
FROM t LEFT JOIN kept USING (doc_id)
"""


def op2_nearest_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.ann import nearest

    return nearest(table(spark, sf_dir, "embeddings"), F.col("vec_id") % 20 == 0)


def op3_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.bpe import encode_documents

    return encode_documents(table(spark, sf_dir, "documents"), token_digests, "n_tokens long, ids_sha256 string, decoded_sha256 string")


def token_digests(codec, ids: list[int]) -> tuple:
    """Columns of op3 from the ids of a text and the text they decode to."""
    names = codec.names
    listed = ",".join([names[i] for i in ids])
    decoded = codec.decode(ids).encode("utf-8", "surrogatepass")
    return len(ids), hashlib.sha256(listed.encode()).hexdigest(), hashlib.sha256(decoded).hexdigest()


def op4_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.quality import KEEP, fit_quality, held_out, score_quality

    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = fit_quality(docs, labels, ~held_out(F.col("doc_id")))
    return score_quality(docs, model).select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= KEEP).cast("int").alias("predicted"))


def op5_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.mixing import mix_report

    return mix_report(table(spark, sf_dir, "documents"))


def op6_html_extraction(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.html_extract import extract_pages

    return extract_pages(table(spark, sf_dir, "pages")).withColumn("n_chars", F.length("text").cast("long"))


def op7_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.jaccard_join import linked_documents

    return linked_documents(table(spark, sf_dir, "documents"))


#: Pairs of documents with a common shingle, those of them that link, and what links reach.
SQL_JACCARD_JOIN = r"""
WITH RECURSIVE t AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS words FROM documents
), sets AS (
  SELECT DISTINCT doc_id, md5(array_to_string(words[i:i + 4], ' ')) AS shingle FROM (SELECT doc_id, words, unnest(range(1, greatest(2, len(words) - 3))) AS i FROM t WHERE len(words) > 0)
), sizes AS (SELECT doc_id, count(*) AS n FROM sets GROUP BY doc_id),
shared AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS n FROM sets a JOIN sets b USING (shingle) WHERE a.doc_id <> b.doc_id GROUP BY ALL),
links AS (SELECT a, b FROM shared JOIN sizes x ON x.doc_id = a JOIN sizes y ON y.doc_id = b WHERE 100 * shared.n >= 75 * (x.n + y.n - shared.n)),
reached AS (SELECT a, b FROM links UNION SELECT reached.a, links.b FROM reached JOIN links ON reached.b = links.a),
least AS (SELECT a AS doc_id, min(b) AS other FROM reached GROUP BY a)
SELECT doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, least(doc_id, coalesce(other, doc_id)) AS component_id
FROM t LEFT JOIN sizes USING (doc_id) LEFT JOIN least USING (doc_id)
"""


def op8_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.exact_dedup import exact_duplicates

    return exact_duplicates(table(spark, sf_dir, "documents")).drop("_row")


SQL_EXACT_DEDUP = r"""
WITH t AS (
  SELECT doc_id, length(coalesce(text, '')) AS n_cp,
         regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g') AS norm
  FROM documents
), w AS (
  SELECT *, first_value(doc_id) OVER (PARTITION BY norm ORDER BY n_cp DESC, doc_id) AS keep_id,
         count(*) OVER (PARTITION BY norm) AS group_size
  FROM t
)
SELECT doc_id, keep_id, CAST(group_size AS BIGINT) AS group_size, doc_id = keep_id AS kept, sha256(norm) AS text_sha256
FROM w
"""


def op9_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.line_dedup import drop_boilerplate

    pages = drop_boilerplate(table(spark, sf_dir, "pages"))
    kept = F.array_join("kept", "\n")
    return pages.select("page_id", "host", F.size("lines").cast("long").alias("n_lines"), (F.size("lines") - F.size("kept")).cast("long").alias("n_dropped"), F.sha2(kept, 256).alias("kept_sha256"))


def op10_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from tupleforge.llm.quality import held_out
    from tupleforge.llm.toxicity import TOXIC, score_toxicity

    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    out = held_out(F.col("doc_id"), 3, 1)
    return score_toxicity(docs, labels, ~out).select("doc_id", out.alias("held_out"), "score", (F.col("score") >= TOXIC).cast("int").alias("predicted"))


def _sql_line_dedup() -> str:
    from tupleforge.llm.line_dedup import BREAKS, MARKUP, RATIO, UNSEEN

    return f"""
WITH p AS (
  SELECT row_number() OVER () AS page, page_id, lower(regexp_extract(coalesce(url, ''), '^[a-zA-Z][a-zA-Z0-9+.\\-]*://(?:[^/?#@]*@)?([^/?#:]+)', 1)) AS host,
         list_filter(list_transform(string_split(regexp_replace(regexp_replace(regexp_replace(coalesce(html, ''), '{UNSEEN}', ' ', 'g'), '{BREAKS}', chr(10), 'g'), '{MARKUP}', '', 'g'), chr(10)),
                     lambda x: trim(regexp_replace(x, '[ \\t\\r\\f\\x0B]+', ' ', 'g'))), lambda x: x <> '') AS lines
  FROM pages
), totals AS (SELECT host, count(*) AS pages FROM p GROUP BY host),
each_line AS (SELECT page, page_id, host, unnest(lines) AS line, generate_subscripts(lines, 1) AS pos FROM p),
counts AS (SELECT host, line, count(DISTINCT page) AS n FROM each_line GROUP BY host, line),
frequent AS (SELECT host, line FROM counts JOIN totals USING (host) WHERE (n - 1) / pages > {RATIO}),
kept AS (SELECT page, list(line ORDER BY pos) AS kept FROM each_line ANTI JOIN frequent USING (host, line) GROUP BY page)
SELECT page_id, host, len(lines) AS n_lines, len(lines) - coalesce(len(kept), 0) AS n_dropped, sha256(coalesce(array_to_string(kept, chr(10)), '')) AS kept_sha256
FROM p LEFT JOIN kept USING (page)
"""


#: The whole line of a source in one window; the engine sums buckets of it first, which gives the same places.
SQL_MIX = r"""
WITH t AS (
  SELECT doc_id, source, CAST(len(regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')) AS BIGINT) AS size,
         md5(coalesce(CAST(doc_id AS VARCHAR), '') || '|17|' || coalesce(text, '')) AS chance
  FROM documents
), per_source AS (
  SELECT source, sum(size)::BIGINT AS s, [5, 2, 1][1 + (row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3]::BIGINT AS w FROM t GROUP BY source
), ranked AS (
  SELECT *, sum(s) OVER () AS total, sum(w) OVER () - coalesce(sum(w) OVER before, 0) AS weight_left, coalesce(sum(3 * s) OVER before, 0) AS used
  FROM per_source WINDOW before AS (ORDER BY s / w, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)
), capped AS (SELECT *, w * (total - used) > 3 * s * weight_left AS full_up FROM ranked),
targets AS (
  SELECT source, s, CASE WHEN full_up THEN (3 * s)::DOUBLE ELSE (w * (total - coalesce(sum(3 * s) FILTER (full_up) OVER (), 0)))::DOUBLE / (sum(w) FILTER (NOT full_up) OVER ())::DOUBLE END AS target FROM capped
), lines AS (
  SELECT source, s, target, CASE WHEN s > 0 THEN floor(target / s * 4294967296.0)::HUGEINT ELSE 0 END AS each,
         ('0x' || substr(md5(coalesce(source, '|') || '|17'), 1, 8))::BIGINT AS first
  FROM targets
), sized AS (
  SELECT *, length(bin(size + 1)) - 1 AS power, ('0x' || substr(chance, 1, 8))::BIGINT % 1024 AS salt, ('0x' || substr(chance, 9, 8))::BIGINT AS shuffled
  FROM t
), placed AS (
  SELECT doc_id, size, row_number() OVER (PARTITION BY sized.source ORDER BY power * 4 + (((size + 1) * 4) >> power), salt, size, shuffled, doc_id NULLS FIRST) AS place, s, target, each, first
  FROM sized JOIN lines ON sized.source IS NOT DISTINCT FROM lines.source
)
SELECT doc_id, size, s AS source_size, target, CAST(size * ((first + place * each) // 4294967296 - (first + (place - 1) * each) // 4294967296) AS BIGINT) AS taken
FROM placed
"""


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {name: f for name, f in globals().items() if name.startswith("op") and callable(f)}


def oracle_sql() -> dict[str, str]:
    return {"op1_substring_dedup": SQL_SUBSTRING_DEDUP, "op7_jaccard_join": SQL_JACCARD_JOIN, "op5_mix_sources": SQL_MIX, "op8_exact_dedup": SQL_EXACT_DEDUP, "op9_line_dedup": _sql_line_dedup()}
