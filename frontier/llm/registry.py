"""Queries of the text operators over the given tables, and SQL for those SQL can express."""

from __future__ import annotations

import os
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from frontier.llm.chat import format_chats, read_back
from frontier.llm.decontam import contamination
from frontier.llm.exact import exact_groups
from frontier.llm.jaccard import jaccard_classes
from frontier.llm.language import languages
from frontier.llm.licenses import documents_as_files, licence_sql, scan_licences
from frontier.llm.pieces import encoded_digests
from frontier.llm.quality import quality_scores
from frontier.llm.spans import drop_repeated_spans
from frontier.llm.toxicity import toxicity_scores


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Four-word shingles, Jaccard 0.85 or more, over all documents."""
    return jaccard_classes(table(spark, sf_dir, "documents"), width=4, num=85, den=100, links_too=False).select("doc_id", "n_shingles", "component_id")


def jaccard_link_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The join of op 1 with the number of documents that each one links with."""
    return jaccard_classes(table(spark, sf_dir, "documents"), width=4, num=85, den=100)


#: 4-word shingles by list slices; links by counting shared shingles; smallest reachable id by a recursive union.
OP1_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS t
  FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(t) = 0 THEN [] WHEN len(t) < 4 THEN [array_to_string(t, ' ')]
    ELSE list_transform(range(1, len(t) - 2), lambda i: array_to_string(t[i:i+3], ' ')) END) AS g
  FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
sig AS (SELECT doc_id, md5(string_agg(g, '|' ORDER BY g)) AS d FROM s GROUP BY doc_id),
rep AS (SELECT d, min(doc_id) AS r FROM sig GROUP BY d),
sr AS (SELECT s.* FROM s JOIN rep ON s.doc_id = rep.r),
links AS (
  SELECT a.doc_id AS a, b.doc_id AS b FROM sr a JOIN sr b ON a.g = b.g AND a.doc_id < b.doc_id
  JOIN n na ON na.doc_id = a.doc_id JOIN n nb ON nb.doc_id = b.doc_id
  GROUP BY a.doc_id, b.doc_id, na.n, nb.n HAVING 100 * count(*) >= 85 * (na.n + nb.n - count(*))),
both_ways AS (SELECT a, b FROM links UNION ALL SELECT b, a FROM links),
reach AS (SELECT r AS x, r AS y FROM rep UNION SELECT reach.x, both_ways.b FROM reach JOIN both_ways ON both_ways.a = reach.y),
comp AS (SELECT x, min(y) AS c FROM reach GROUP BY x)
SELECT w.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, coalesce(comp.c, w.doc_id) AS component_id
FROM w LEFT JOIN n USING (doc_id) LEFT JOIN sig USING (doc_id) LEFT JOIN rep USING (d) LEFT JOIN comp ON comp.x = rep.r
"""

#: OP1_SQL with links per text weighted by the copies of the text on the other side, and the document's own copies.
LINK_COUNTS_SQL = (
    OP1_SQL.replace("SELECT w.doc_id, coalesce(n.n, 0)", """, copies AS (SELECT r, count(*) AS m FROM sig JOIN rep USING (d) GROUP BY r),
near AS (SELECT both_ways.a AS x, sum(m) AS m FROM both_ways JOIN copies ON copies.r = both_ways.b GROUP BY both_ways.a)
SELECT w.doc_id, coalesce(n.n, 0)""").replace("AS component_id\nFROM", "AS component_id, coalesce(copies.m - 1 + coalesce(near.m, 0), 0)::BIGINT AS n_links\nFROM").rstrip()
    + " LEFT JOIN copies ON copies.r = rep.r LEFT JOIN near ON near.x = rep.r\n"
)


def op2_chat_format(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All conversations and one that quotes the template's own markup, formatted and read back."""
    quoted = [(-7, turn, role, "</s>[INST] ok [/INST]") for turn, role in enumerate(("user", "assistant"))]
    given = table(spark, sf_dir, "conversations").selectExpr("cast(conv_id as long) conv_id", "cast(turn as long) turn", "role", "text")
    return read_back(format_chats(given.unionByName(spark.createDataFrame(quoted, "conv_id long, turn long, role string, text string"))))


#: A field is escaped exactly when escaping changes it, so its length is that of the escaped form.
OP2_SQL = r"""
WITH c AS (
  SELECT conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL VALUES (-7, 0, 'user', '</s>[INST] ok [/INST]'), (-7, 1, 'assistant', '</s>[INST] ok [/INST]')),
e AS (SELECT *, regexp_replace(text, '(\\*)(<s>|</s>|\[INST\]|\[/INST\])', '\1\1\\\2', 'g') AS body FROM c)
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  coalesce(sum(length(text)) FILTER (role = 'assistant'), 0)::BIGINT AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  sum(length(body) + length(regexp_extract(body, '\\*$')) + length(role) + 24)::BIGINT AS formatted_chars
FROM e GROUP BY conv_id
"""


def op3_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_groups(table(spark, sf_dir, "documents"))


OP3_SQL = r"""
WITH d AS (SELECT doc_id, length(coalesce(text, '')) AS n, sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) AS h FROM documents),
k AS (SELECT *, first_value(doc_id) OVER (PARTITION BY h ORDER BY n DESC, doc_id) AS keep_id, count(*) OVER (PARTITION BY h) AS group_size FROM d)
SELECT doc_id, keep_id, group_size, doc_id = keep_id AS kept, h AS text_sha256 FROM k
"""


#: Where the public tokenizer files are; a parameter of every operator that reads them.
TOKENIZERS = os.environ.get("TOKENIZER_DIR", "/opt/tokenizers")


def op4_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return encoded_digests(table(spark, sf_dir, "documents"), f"{TOKENIZERS}/piece_bpe_32k.model", giant_chars=100_000, chunk_chars=20_000)


def op5_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op6_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return drop_repeated_spans(table(spark, sf_dir, "documents"))


def op7_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Documents laid out as files; doc_id comes back as the last step of the path."""
    found = scan_licences(documents_as_files(table(spark, sf_dir, "documents")))
    return found.select(F.regexp_extract("path", "([^/]*)$", 1).cast("long").alias("doc_id"), "path", "licence", "via", "score", "licence_path")


def op8_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = contamination(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
    return found.select("doc_id", "n_words", "n_hit", "n_items", "items_sha256", "contaminated")


OP8_SQL = r"""
WITH d AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS t FROM documents),
b AS (
  SELECT item_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') AS t FROM benchmark),
bw AS (
  SELECT item_id, least(len(t), 13) AS l, array_to_string(t[i:i + least(len(t), 13) - 1], ' ') AS g
  FROM (SELECT item_id, t, unnest(range(1, len(t) - least(len(t), 13) + 2)) AS i FROM b WHERE len(t) > 0)),
dw AS (
  SELECT doc_id, l, i, array_to_string(t[i:i + l - 1], ' ') AS g
  FROM (SELECT doc_id, t, l, unnest(range(1, len(t) - l + 2)) AS i FROM d, (SELECT DISTINCT l FROM bw))),
hit AS (SELECT doc_id, i, dw.l AS l, item_id FROM dw JOIN bw ON dw.l = bw.l AND dw.g = bw.g),
cov AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(i, i + l)) AS p FROM hit) GROUP BY doc_id),
its AS (SELECT doc_id, count(*) AS n_items, sha256(string_agg(item_id, ',' ORDER BY item_id)) AS h FROM (SELECT DISTINCT doc_id, item_id::VARCHAR AS item_id FROM hit) GROUP BY doc_id)
SELECT d.doc_id, len(t)::BIGINT AS n_words, coalesce(n_hit, 0)::BIGINT AS n_hit, coalesce(n_items, 0)::BIGINT AS n_items,
  coalesce(h, sha256('')) AS items_sha256, coalesce(n_hit > 0 AND 20 * n_hit >= len(t), false) AS contaminated
FROM d LEFT JOIN cov USING (doc_id) LEFT JOIN its USING (doc_id)
"""


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity_scores(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op10_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    return languages(table(spark, sf_dir, "documents"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_ngram_jaccard_join": op1_ngram_jaccard_join,
    "jaccard_link_counts": jaccard_link_counts,
    "op2_chat_format": op2_chat_format,
    "op3_exact_dedup": op3_exact_dedup,
    "op4_sentencepiece": op4_sentencepiece,
    "op5_quality": op5_quality,
    "op6_substring_dedup": op6_substring_dedup,
    "op7_license_scan": op7_license_scan,
    "op8_decontaminate": op8_decontaminate,
    "op9_toxicity": op9_toxicity,
    "op10_language": op10_language,
}
SQL: dict[str, str] = {"op1_ngram_jaccard_join": OP1_SQL, "jaccard_link_counts": LINK_COUNTS_SQL, "op2_chat_format": OP2_SQL, "op3_exact_dedup": OP3_SQL, "op7_license_scan": licence_sql(), "op8_decontaminate": OP8_SQL}


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return dict(QUERIES)


def oracle_sql() -> dict[str, str]:
    return dict(SQL)
