"""Registered queries of the training-data operators, with production parameters, and their SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from kshell.llm import decontamination, html_text, jaccard_join, line_dedup, packing, substring_dedup, token_codec, token_transducer, toxicity, winnowing
from kshell.llm.common import table


def op1_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = decontamination.decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"), window=10)
    return out.select("doc_id", "n_words", "n_hit", "n_items", F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), "contaminated")


def op2_token_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_codec.read_token_files(spark, token_codec.encode_documents(table(spark, sf_dir, "documents"), "word_bpe_49k.json", end_id=2))


def op3_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return html_text.extract(table(spark, sf_dir, "pages"))


def op4_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = substring_dedup.remove_repeats(table(spark, sf_dir, "documents"), window=35)
    return out.select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return token_transducer.token_counts(table(spark, sf_dir, "documents"), "piece_bpe_32k.model", limit=4096)


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = line_dedup.cut_lines(table(spark, sf_dir, "documents"), host="source", ratio=line_dedup.RATIO, min_pages=line_dedup.MIN_PAGES)
    return out.select("own.doc_id", F.col("lines").alias("n_lines"), F.col("dropped").alias("n_dropped"), F.sha2(F.coalesce("text", F.lit("")), 256).alias("kept_sha256"))


def op7_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), threshold=0.7)


def op8_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join_components(table(spark, sf_dir, "documents"), k=3)


def jaccard_links(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_join.join_links(table(spark, sf_dir, "documents"), k=3)


def op9_winnowing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return winnowing.edited_fingerprints(table(spark, sf_dir, "documents"), k=3, w=8)


def op10_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), "word_bpe_49k.json", end_id=2, window=4096)


QUERIES = {f.__name__: f for f in (op1_decontamination, op2_token_files, op3_html_text, op4_substring_dedup, op5_token_counts, op6_line_dedup, op7_toxicity, op8_jaccard_join, jaccard_links, op9_winnowing, op10_packing)}

_DOC_WORDS = r"regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

_CLASSES = """
WITH RECURSIVE d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
s AS (SELECT DISTINCT doc_id, array_to_string(w[i:i + 2], ' ') AS g FROM d, unnest(range(1, greatest(len(w) - 1, least(len(w), 1) + 1))) AS t(i)),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
p AS (SELECT a.doc_id AS u, b.doc_id AS v, count(*) AS c FROM s a JOIN s b ON a.g = b.g AND a.doc_id < b.doc_id GROUP BY 1, 2),
e AS (SELECT u, v FROM p JOIN n x ON x.doc_id = u JOIN n y ON y.doc_id = v WHERE 100 * c >= 90 * (x.n + y.n - c)),
z AS (SELECT u, v FROM e UNION ALL SELECT v, u FROM e),
reach AS (SELECT u, v FROM z UNION SELECT reach.u, z.v FROM reach JOIN z ON reach.v = z.u),
c AS (SELECT u, min(v) AS m FROM reach GROUP BY u)"""

SQL: dict[str, str] = {
    "op1_decontamination": f"""
WITH d AS (SELECT doc_id, {_DOC_WORDS} AS w FROM documents),
b AS (SELECT item_id, {_DOC_WORDS} AS w FROM benchmark),
bw AS (SELECT DISTINCT item_id, least(len(w), 10) AS k, array_to_string(w[s:s + least(len(w), 10) - 1], ' ') AS g
       FROM b, unnest(range(1, greatest(len(w) - 10, 0) + 2)) AS t(s) WHERE len(w) > 0),
dw AS (SELECT doc_id, s, k, array_to_string(w[s:s + k - 1], ' ') AS g
       FROM d, (SELECT DISTINCT k FROM bw) AS sizes, unnest(range(1, len(w) - k + 2)) AS t(s)),
h AS (SELECT doc_id, s, bw.k AS k, item_id FROM dw JOIN bw ON dw.g = bw.g AND dw.k = bw.k),
p AS (SELECT doc_id, count(DISTINCT s + o) AS n_hit FROM h, unnest(range(0, k)) AS t(o) GROUP BY doc_id),
i AS (SELECT doc_id, count(*) AS n_items, string_agg(x, ',' ORDER BY x) AS items
      FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS x FROM h) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit,
       CAST(coalesce(n_items, 0) AS BIGINT) AS n_items, sha256(coalesce(items, '')) AS items_sha256,
       coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN p USING (doc_id) LEFT JOIN i USING (doc_id)""",
    "op4_substring_dedup": """
WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
g AS (SELECT doc_id, s, array_to_string(w[s:s + 34], ' ') AS x FROM d, unnest(range(1, len(w) - 33)) AS t(s)),
r AS (SELECT doc_id, s FROM (SELECT doc_id, s, count(*) OVER (PARTITION BY x) AS c FROM g) WHERE c > 1),
gone AS (SELECT DISTINCT doc_id, s + o AS i FROM r, unnest(range(0, 35)) AS t(o)),
each AS (SELECT doc_id, i, w[i] AS word FROM d, unnest(range(1, len(w) + 1)) AS t(i)),
kept AS (SELECT doc_id, string_agg(word, ' ' ORDER BY i) AS text, count(*) AS n FROM each ANTI JOIN gone USING (doc_id, i) GROUP BY doc_id)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(len(w) - coalesce(n, 0) AS BIGINT) AS n_removed,
       sha256(coalesce(kept.text, '')) AS kept_sha256
FROM d LEFT JOIN kept USING (doc_id)""",
    "op6_line_dedup": """
WITH d AS (SELECT row_number() OVER () AS r, doc_id, source, text FROM documents),
l AS (SELECT r, source, i, line, trim(line, chr(32) || chr(9) || chr(13)) AS k
      FROM (SELECT r, source, unnest(string_split(text, chr(10))) AS line, generate_subscripts(string_split(text, chr(10)), 1) AS i FROM d WHERE text IS NOT NULL)),
t AS (SELECT source, count(*) AS n FROM d GROUP BY source),
b AS (SELECT l.source, k FROM l JOIN t ON l.source IS NOT DISTINCT FROM t.source WHERE k <> '' GROUP BY l.source, k, t.n
      HAVING count(DISTINCT r) >= 3 AND count(DISTINCT r) / t.n > 0.1),
m AS (SELECT l.*, b.k IS NOT NULL AS drop_it FROM l LEFT JOIN b ON l.source IS NOT DISTINCT FROM b.source AND l.k = b.k),
o AS (SELECT r, count(*) AS n_lines, count(*) FILTER (drop_it) AS n_dropped,
             coalesce(string_agg(line, chr(10) ORDER BY i) FILTER (NOT drop_it), '') AS kept FROM m GROUP BY r)
SELECT d.doc_id, CAST(coalesce(n_lines, 0) AS BIGINT) AS n_lines, CAST(coalesce(n_dropped, 0) AS BIGINT) AS n_dropped,
       sha256(coalesce(kept, '')) AS kept_sha256
FROM d LEFT JOIN o USING (r)""",
    "op8_jaccard_join": _CLASSES + """
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce(m, d.doc_id)) AS component_id
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN c ON c.u = d.doc_id""",
    "jaccard_links": _CLASSES + """,
k AS (SELECT u, count(*) AS n_links FROM (SELECT u, v FROM e UNION ALL SELECT v, u FROM e) GROUP BY u)
SELECT d.doc_id, CAST(coalesce(n, 0) AS BIGINT) AS n_shingles, least(d.doc_id, coalesce(m, d.doc_id)) AS component_id, CAST(coalesce(n_links, 0) AS BIGINT) AS n_links
FROM d LEFT JOIN n USING (doc_id) LEFT JOIN c ON c.u = d.doc_id LEFT JOIN k ON k.u = d.doc_id""",
}
