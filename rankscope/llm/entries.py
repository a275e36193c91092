"""Queries opN_<name> over the given tables, and their SQL where there is any."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from rankscope.llm import decontamination, embedding_dedup, html_text, language_id, minhash, pieces, substring_dedup, token_counts, tool_calls, url_filter

Query = Callable[[SparkSession, str], DataFrame]


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1(spark: SparkSession, sf_dir: str) -> DataFrame:
    calls, results = tool_calls.from_turns(table(spark, sf_dir, "conversations"))
    return tool_calls.link(calls, results, tool_calls.REPLY)


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return pieces.encoded(table(spark, sf_dir, "documents"), pieces.model_path(spark))


def op3(spark: SparkSession, sf_dir: str) -> DataFrame:
    from pyspark.sql import functions as F

    docs = table(spark, sf_dir, "documents")
    found = language_id.identify(docs, language_id.fit(language_id.training_part(docs)))
    held_out = F.coalesce(F.crc32(F.col("doc_id").cast("string")) % 3 == 1, F.lit(False))
    return found.select("doc_id", held_out.alias("held_out"), "lang_pred", "score", "cross_entropy", "rejected")


def op4(spark: SparkSession, sf_dir: str) -> DataFrame:
    return embedding_dedup.near_duplicates(table(spark, sf_dir, "embeddings")).drop("label")


def op5(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filter.judge(table(spark, sf_dir, "pages"))


def op6(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontamination.contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op7(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minhash.near_duplicates(table(spark, sf_dir, "documents"), 4, 80)


def op8(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages"))


def op9(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_counts.count_documents(table(spark, sf_dir, "documents"), pieces.model_path(spark))


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return substring_dedup.digests(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Query] = {
    "op1_tool_call_linking": op1,
    "op2_sentencepiece": op2,
    "op3_language_id": op3,
    "op4_embedding_near_dedup": op4,
    "op5_url_filter": op5,
    "op6_decontamination": op6,
    "op7_minhash_near_dedup": op7,
    "op8_html_extraction": op8,
    "op9_token_counts": op9,
    "op10_substring_dedup": op10,
}

ORACLES: dict[str, str] = {
    "op4_embedding_near_dedup": """
        WITH RECURSIVE good AS (
            SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings
            WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0
        ), linked AS (
            SELECT a.vec_id AS x, b.vec_id AS y FROM good a JOIN good b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.e) = len(b.e)
            WHERE list_cosine_similarity(a.e, b.e) >= 0.98
        ), reach AS (
            SELECT vec_id AS x, vec_id AS y FROM embeddings
            UNION
            SELECT r.x, l.y FROM reach r JOIN linked l ON l.x = r.y
        )
        SELECT v.vec_id, (SELECT count(*) FROM linked l WHERE l.x = v.vec_id) AS n_links, min(r.y) AS component_id, min(r.y) = v.vec_id AS kept
        FROM embeddings v JOIN reach r ON r.x = v.vec_id GROUP BY v.vec_id
    """,
    "op7_minhash_near_dedup": """
        WITH RECURSIVE docs AS (
            SELECT doc_id, list_filter(regexp_split_to_array(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w
            FROM documents
        ), shingles AS (
            SELECT DISTINCT doc_id, array_to_string(w[s:s + 3], ' ') AS g
            FROM (SELECT doc_id, w, unnest(range(1, greatest(len(w) - 2, 2))) AS s FROM docs WHERE len(w) > 0)
        ), sizes AS (
            SELECT doc_id, count(*) AS n FROM shingles GROUP BY doc_id
        ), shared AS (
            SELECT a.doc_id AS x, b.doc_id AS y, count(*) AS n FROM shingles a JOIN shingles b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2
        ), linked AS (
            SELECT x, y FROM shared s JOIN sizes a ON a.doc_id = x JOIN sizes b ON b.doc_id = y WHERE 100 * s.n >= 80 * (a.n + b.n - s.n)
        ), both_ways AS (
            SELECT x, y FROM linked UNION SELECT y, x FROM linked
        ), reach AS (
            SELECT doc_id AS x, doc_id AS y FROM documents
            UNION
            SELECT r.x, b.y FROM reach r JOIN both_ways b ON b.x = r.y
        )
        SELECT d.doc_id, coalesce(s.n, 0) AS n_shingles, min(r.y) AS component_id, min(r.y) = d.doc_id AS kept
        FROM documents d JOIN reach r ON r.x = d.doc_id LEFT JOIN sizes s ON s.doc_id = d.doc_id GROUP BY d.doc_id, s.n
    """,
    "op10_substring_dedup": """
        WITH docs AS (
            SELECT doc_id, list_filter(regexp_split_to_array(coalesce(text, ''), '[\\x20\\x09-\\x0D]+'), lambda x: x <> '') AS w FROM documents
        ), runs AS (
            SELECT doc_id, s, md5(array_to_string(w[s:s + 34], ' ')) AS h FROM (SELECT doc_id, w, unnest(range(1, len(w) - 33)) AS s FROM docs WHERE len(w) >= 35)
        ), again AS (
            SELECT h FROM runs GROUP BY h HAVING count(*) > 1
        ), covered AS (
            SELECT DISTINCT doc_id, s + i AS p FROM runs SEMI JOIN again USING (h), range(35) t(i)
        ), gone AS (
            SELECT doc_id, list(p) AS ps, count(*) AS n FROM covered GROUP BY doc_id
        )
        SELECT doc_id, len(w) AS n_words, coalesce(n, 0) AS n_removed,
               sha256(array_to_string(list_filter(w, lambda x, i: NOT list_contains(coalesce(ps, []), i)), ' ')) AS kept_sha256
        FROM docs LEFT JOIN gone USING (doc_id)
    """,
    "op1_tool_call_linking": """
        WITH RECURSIVE turns AS (
            SELECT conv_id, turn, role, text FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL AND role IS NOT NULL
        ), calls AS (
            SELECT conv_id, turn, arg_min(role, role || coalesce(text, '')) AS role, arg_min(text, role || coalesce(text, '')) AS text
            FROM turns WHERE role <> 'assistant' GROUP BY conv_id, turn
        ), results AS (
            SELECT conv_id, turn, min(text) AS content FROM turns WHERE role = 'assistant' GROUP BY conv_id, turn
        ), ways AS (
            SELECT conv_id, turn, 0 AS level FROM calls
            UNION
            SELECT c.conv_id, c.turn, w.level + 1 FROM ways w JOIN calls c ON c.conv_id = w.conv_id AND c.turn - w.turn IN (1, 2)
        ), deep AS (
            SELECT conv_id, turn, max(level) AS level FROM ways GROUP BY conv_id, turn
        )
        SELECT coalesce(c.conv_id, r.conv_id) AS conv_id, coalesce(c.turn, r.turn) AS turn,
               coalesce(c.conv_id, r.conv_id) || ':' || coalesce(c.turn, r.turn - 1) AS call_id,
               CAST(d.level AS INTEGER) AS level,
               CASE WHEN c.conv_id IS NULL THEN 'orphan' WHEN c.text IS NULL THEN 'invalid' WHEN r.conv_id IS NULL THEN 'unanswered' ELSE 'linked' END AS status,
               '{"arguments":' || CASE WHEN c.conv_id IS NULL THEN 'null' ELSE '{"role":' || to_json(c.role) || ',"text":' || to_json(c.text) || ',"turn":' || c.turn || '}' END
               || ',"id":"' || coalesce(c.conv_id, r.conv_id) || ':' || coalesce(c.turn, r.turn - 1) || '","level":' || coalesce(CAST(d.level AS VARCHAR), 'null')
               || ',"name":' || CASE WHEN c.conv_id IS NULL THEN 'null' ELSE '"reply"' END || ',"result":' || coalesce(CAST(to_json(r.content) AS VARCHAR), 'null') || '}' AS json
        FROM calls c FULL JOIN results r ON r.conv_id = c.conv_id AND r.turn = c.turn + 1
        LEFT JOIN deep d ON d.conv_id = c.conv_id AND d.turn = c.turn
    """,
}
