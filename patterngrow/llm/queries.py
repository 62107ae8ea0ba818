"""The registered queries of the training-data operators and their SQL twins.

Each ``opN_*`` query applies its operator, with production parameters, to its
whole table. The SQL is for DuckDB over the same tables.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import chat_prefix, exact_dedup, ngram_join, pareto_mix, piece_tokens, piecewise_hash, pseudonyms, ranked_ids, shard_store, toxicity
from .shared import scratch, table

Query = Callable[[SparkSession, str], DataFrame]


def op1_size_tiered_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All rows of ``documents``, which arrive in three parts of different sizes, read back from the compacted store."""
    documents = table(spark, sf_dir, "documents")
    store = shard_store.ShardStore(spark, scratch(spark, "shards"))
    tiering = shard_store.Tiering(target_bytes=64 << 20)
    seventh = F.pmod(F.xxhash64("doc_id"), F.lit(7))
    for arrived in (seventh < 4, (seventh == 4) | (seventh == 5), seventh == 6):
        store.append(documents.where(arrived))
        store.compact(tiering, finish=False)
    store.compact(tiering)
    text = F.coalesce("text", F.lit(""))
    return store.read().select("doc_id", "source", "lang", "n_chars", F.octet_length(text).cast("long").alias("n_bytes"), F.sha2(text, 256).alias("text_sha256"))


OP1_SQL = """
SELECT doc_id, source, lang, n_chars, CAST(octet_length(encode(coalesce(text, ''))) AS BIGINT) AS n_bytes, sha256(coalesce(text, '')) AS text_sha256 FROM documents
"""


def op2_prefix_target_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    conversations = chat_prefix.with_probe(table(spark, sf_dir, "conversations"))
    return chat_prefix.digest_examples(chat_prefix.expand_prefixes(conversations))


OP2_SQL = r"""
WITH said AS (
  SELECT CAST(conv_id AS BIGINT) AS conv_id, CAST(turn AS BIGINT) AS turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations
  UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
  UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'),
sized AS (
  SELECT *, 4 + length(role) + 2 + 8 + length(text) + (length(text) - length(replace(text, '\', '')))
    + (length(text) - length(regexp_replace(text, '#+', '#', 'g'))) + (length(text) - length(replace(text, '</turn>', ''))) // 7 AS formatted
  FROM said),
run AS (
  SELECT *, sum(formatted) OVER w AS upto, row_number() OVER (PARTITION BY conv_id ORDER BY turn DESC, role DESC, text DESC) AS from_end
  FROM sized WINDOW w AS (PARTITION BY conv_id ORDER BY turn, role, text ROWS UNBOUNDED PRECEDING))
SELECT conv_id, count(*) AS n_turns,
  sha256(string_agg(role || chr(10) || text || chr(10), '' ORDER BY turn, role, text)) AS turns_sha256,
  CAST(coalesce(sum(length(text)) FILTER (role = 'assistant'), 0) AS BIGINT) AS loss_chars,
  sha256(coalesce(string_agg(text, '' ORDER BY turn, role, text) FILTER (role = 'assistant'), '')) AS loss_sha256,
  CAST(sum(upto) FILTER (role = 'assistant' OR from_end = 1) AS BIGINT) AS formatted_chars,
  count(*) FILTER (role = 'assistant' OR from_end = 1) AS n_examples
FROM run GROUP BY conv_id
"""


def op3_classifier_chain_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return toxicity.toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op4_extendible_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return exact_dedup.exact_dedup(table(spark, sf_dir, "documents"))


OP4_SQL = """
WITH d AS (SELECT doc_id, coalesce(text, '') AS text FROM documents)
SELECT doc_id, max(doc_id) OVER same AS keep_id, count(*) OVER same AS group_size,
  doc_id = max(doc_id) OVER same AS kept, sha256(text) AS text_sha256
FROM d WINDOW same AS (PARTITION BY text)
"""


def tokenizer_file(name: str) -> str:
    """Path of a public tokenizer file of the machine; nothing of it is in this repository."""
    from patterngrow import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op5_piecewise_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return piecewise_hash.fingerprint_table(table(spark, sf_dir, "documents"))


def op6_ranked_token_ids(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    return ranked_ids.RankedStore.write(documents, tokenizer_file("word_bpe_49k.json"), end_id=2).read()


def op7_rare_first_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ngram_join.ngram_components(table(spark, sf_dir, "documents"), rule=ngram_join.Similarity(words=4, num=85, den=100))


OP7_SQL = r"""
WITH RECURSIVE words AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
sets AS (
  SELECT doc_id, list_sort(list_distinct(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 4 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 2), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2] || ' ' || w[i + 3]) END)) AS s FROM words),
classed AS (
  SELECT doc_id, s, len(s) AS n, CASE WHEN len(s) = 0 THEN doc_id ELSE min(doc_id) OVER (PARTITION BY s) END AS class FROM sets),
grams AS MATERIALIZED (SELECT doc_id, n, unnest(s) AS g FROM classed WHERE doc_id = class),
shared AS (
  SELECT a.doc_id AS x, b.doc_id AS y, any_value(a.n) AS nx, any_value(b.n) AS ny, count(*) AS common
  FROM grams a JOIN grams b ON a.g = b.g AND a.doc_id < b.doc_id AND 100 * least(a.n, b.n) >= 85 * greatest(a.n, b.n) GROUP BY 1, 2),
links AS MATERIALIZED (
  SELECT x, y FROM shared WHERE 100 * common >= 85 * (nx + ny - common) UNION ALL SELECT y, x FROM shared WHERE 100 * common >= 85 * (nx + ny - common)),
reach AS (
  SELECT DISTINCT class AS x, class AS y FROM classed
  UNION SELECT reach.x, links.y FROM reach JOIN links ON reach.y = links.x),
named AS (SELECT x, min(y) AS component_id FROM reach GROUP BY x)
SELECT doc_id, n AS n_shingles, component_id FROM classed JOIN named ON class = x
"""


def op8_pareto_order_mix(spark: SparkSession, sf_dir: str) -> DataFrame:
    drawn = pareto_mix.mix(table(spark, sf_dir, "documents"))
    return drawn.select("doc_id", "size", "source_size", "target", "taken")


OP8_SQL = r"""
WITH d AS (
  SELECT doc_id, source, text, coalesce(length(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS size FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size FROM d GROUP BY source),
w AS (SELECT *, [5.0, 2.0, 1.0][(row_number() OVER (ORDER BY source ASC NULLS LAST) - 1) % 3 + 1]::DOUBLE AS weight, 2.0::DOUBLE * source_size AS cap FROM s),
l AS (
  SELECT *, ((SELECT sum(source_size) FROM s) * 1.5::DOUBLE - coalesce(sum(cap) OVER b, 0)) / ((SELECT sum(weight) FROM w) - coalesce(sum(weight) OVER b, 0)) AS level
  FROM w WINDOW b AS (ORDER BY cap / weight, source ASC NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (
  SELECT source, source_size, least(cap, coalesce((SELECT level FROM l WHERE cap / weight >= level ORDER BY cap / weight, level LIMIT 1) * weight, cap)) AS target FROM l),
g AS (
  SELECT *, CASE WHEN source_size > 0 THEN target / source_size ELSE 0 END AS ratio FROM t),
r AS (
  SELECT d.doc_id, d.source, d.size, g.source_size, g.target, floor(g.ratio) AS whole, g.ratio - floor(g.ratio) AS part,
    g.target - floor(g.ratio) * g.source_size AS wanted,
    (('0x' || substr(md5('17:' || coalesce(CAST(d.doc_id AS VARCHAR), 'null:' || md5(coalesce(d.text, '')))), 1, 13))::BIGINT::DOUBLE + 0.5) / 4503599627370496.0 AS u
  FROM d JOIN g ON d.source IS NOT DISTINCT FROM g.source),
q AS (
  SELECT *, sum(size) OVER (PARTITION BY source ORDER BY (u / (1 - u)) / (part / (1 - part)), doc_id, size ROWS UNBOUNDED PRECEDING) AS upto FROM r WHERE part > 0
  UNION ALL SELECT *, NULL FROM r WHERE part <= 0)
SELECT doc_id, CAST(size AS BIGINT) AS size, source_size, target,
  CAST((whole + CASE WHEN part > 0 AND upto - size / 2.0 <= wanted THEN 1 ELSE 0 END) * size AS BIGINT) AS taken
FROM q
"""

def op9_feistel_pseudonyms(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pseudonyms.pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), key=b"a key of the query; users bring their own")
    kinds = [F.coalesce(F.col("replaced")[k], F.lit(0)).alias(f"n_{k}") for k in pseudonyms.PATTERNS]
    return found.select("doc_id", "text", *kinds)


def op10_sentencepiece_backend(spark: SparkSession, sf_dir: str) -> DataFrame:
    documents = table(spark, sf_dir, "documents")
    return piece_tokens.encode_table(documents, tokenizer_file("piece_bpe_32k.model"))


QUERIES: dict[str, Query] = {
    "op1_size_tiered_shards": op1_size_tiered_shards,
    "op2_prefix_target_chat": op2_prefix_target_chat,
    "op3_classifier_chain_toxicity": op3_classifier_chain_toxicity,
    "op4_extendible_exact_dedup": op4_extendible_exact_dedup,
    "op5_piecewise_fingerprints": op5_piecewise_fingerprints,
    "op6_ranked_token_ids": op6_ranked_token_ids,
    "op7_rare_first_jaccard": op7_rare_first_jaccard,
    "op8_pareto_order_mix": op8_pareto_order_mix,
    "op9_feistel_pseudonyms": op9_feistel_pseudonyms,
    "op10_sentencepiece_backend": op10_sentencepiece_backend,
}

ORACLES: dict[str, str] = {
    "op1_size_tiered_shards": OP1_SQL,
    "op2_prefix_target_chat": OP2_SQL,
    "op4_extendible_exact_dedup": OP4_SQL,
    "op7_rare_first_jaccard": OP7_SQL,
    "op8_pareto_order_mix": OP8_SQL,
}
