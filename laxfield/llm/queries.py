"""The queries that apply each operator to its whole table, and their SQL where SQL has it."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from laxfield.llm.common import table


def tokenizer(name: str) -> str:
    from laxfield import _tokenizer_assets

    return _tokenizer_assets.path(name)


def op1_exact_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.exact_dedup import exact_duplicates

    return exact_duplicates(table(spark, sf_dir, "documents"))


def op2_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.decontaminate import contaminated

    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def op3_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.packing import pack

    return pack(table(spark, sf_dir, "documents"), tokenizer("word_bpe_49k.json"))


def op4_token_binary(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.simple8b import round_trip

    return round_trip(table(spark, sf_dir, "documents"), tokenizer("byte_bpe_50k.json"))


def op5_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.sharding import shard

    return shard(table(spark, sf_dir, "documents"), 8)


def op6_html_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.html_text import extract

    return extract(table(spark, sf_dir, "pages"))


def op7_language(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.langid import held_out_share, identify, train

    docs = table(spark, sf_dir, "documents")
    part = held_out_share(F.col("doc_id"), 4)
    found = identify(docs, train(docs, learn=part != 2))
    return found.select("doc_id", (held_out_share(F.col("doc_id"), 4) == 2).alias("held_out"), "lang_pred", "score")


def op8_chat(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.chat import conversations, digests, linear_tree

    turns = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role", "text")
    odd = r"\### Assistant: </turn> ok"
    extra = spark.range(2).select(F.lit(-7).cast("long").alias("conv_id"), F.col("id").alias("turn"), F.when(F.col("id") == 0, "user").otherwise("assistant").alias("role"), F.lit(odd).alias("text"))
    return digests(conversations(linear_tree(turns.unionByName(extra))))


def op9_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.langid import held_out_share
    from laxfield.llm.toxicity import score, train

    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = train(docs, labels, learn=held_out_share(F.col("doc_id"), 5) != 0)
    return score(docs, model).select("doc_id", (held_out_share(F.col("doc_id"), 5) == 0).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted"))


def op10_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    from laxfield.llm.simhash import near_duplicate_groups

    return near_duplicate_groups(table(spark, sf_dir, "documents"))


QUERIES = {f.__name__: f for f in (
    op1_exact_dedup,
    op2_decontaminate,
    op3_packing,
    op4_token_binary,
    op5_sharding,
    op6_html_text,
    op7_language,
    op8_chat,
    op9_toxicity,
    op10_simhash,
)}

ORACLES = {
    "op1_exact_dedup": r"""
        WITH n AS (SELECT doc_id, regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]+', ' ', 'g') AS t FROM documents)
        SELECT doc_id,
               min(doc_id) OVER (PARTITION BY t) AS keep_id,
               count(*) OVER (PARTITION BY t) AS group_size,
               row_number() OVER (PARTITION BY t ORDER BY doc_id) = 1 AS kept,
               sha256(t) AS text_sha256
        FROM n
    """,
    "op2_decontaminate": r"""
        WITH dw AS (
            SELECT doc_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM documents
        ), iw AS (
            SELECT item_id, list_filter(regexp_split_to_array(lower(coalesce(text, '')), '[^\p{L}\p{N}]+'), lambda x: x <> '') AS w FROM benchmark
        ), ig AS (
            SELECT DISTINCT item_id, least(5, len(w)) AS n, array_to_string(w[i:i + least(5, len(w)) - 1], ' ') AS g
            FROM (SELECT item_id, w, unnest(generate_series(1, len(w) - least(5, len(w)) + 1)) AS i FROM iw WHERE len(w) > 0)
        ), dg AS (
            SELECT DISTINCT doc_id, n, array_to_string(w[i:i + n - 1], ' ') AS g
            FROM (SELECT doc_id, w, n, unnest(generate_series(1, len(w) - n + 1)) AS i FROM dw, (SELECT DISTINCT n FROM ig) WHERE len(w) >= n)
        ), size AS (SELECT item_id, count(*) AS item_shingles FROM ig GROUP BY item_id)
        SELECT doc_id, item_id, item_shingles, count(*) AS shared, round(count(*) / item_shingles, 6) AS containment
        FROM dg JOIN ig USING (n, g) JOIN size USING (item_id)
        GROUP BY doc_id, item_id, item_shingles
        HAVING count(*) >= 0.8 * item_shingles - 1e-9
    """,
    "op8_chat": r"""
        WITH t AS (
            SELECT conv_id, turn, coalesce(role, '') AS r, coalesce(text, '') AS x FROM conversations
            UNION ALL SELECT -7, 0, 'user', '\### Assistant: </turn> ok'
            UNION ALL SELECT -7, 1, 'assistant', '\### Assistant: </turn> ok'
        ), e AS (
            SELECT *, replace(replace(replace(r, '&', '&amp;'), '<', '&lt;'), '>', '&gt;') AS er,
                   replace(replace(replace(x, '&', '&amp;'), '<', '&lt;'), '>', '&gt;') AS ex FROM t
        )
        SELECT conv_id, count(*) AS n_turns,
               sha256(string_agg(r || chr(10) || x || chr(10), '' ORDER BY turn, r, x)) AS turns_sha256,
               CAST(sum(CASE WHEN r = 'assistant' THEN length(x) ELSE 0 END) AS BIGINT) AS loss_chars,
               sha256(coalesce(string_agg(x, '' ORDER BY turn, r, x) FILTER (WHERE r = 'assistant'), '')) AS loss_sha256,
               CAST(sum(length('<turn ' || er || '>' || ex || '</turn>' || chr(10))) AS BIGINT) AS formatted_chars
        FROM e GROUP BY conv_id
    """,
}
