"""The queries of this folder's operators over whole tables, and DuckDB SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from placematch.llm import bpe, langid, minmax, nndescent, packing, passages, pii, quality, sharding, vafile

SHARDS = 8


def vocabulary(name: str = "word_bpe_49k.json") -> str:
    from placematch import _tokenizer_assets

    return _tokenizer_assets.path(name)


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_rendezvous(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = sharding.numbered(table(spark, sf_dir, "documents"), "doc_id", "text", [1.0] * SHARDS, [1.0] * (SHARDS + 1))
    return out.select("doc_id", "size", "text_crc32", F.lit("key").alias("law"), "shard", "slot", "grown_shard")


def op2_approximation_file(spark: SparkSession, sf_dir: str) -> DataFrame:
    rows = table(spark, sf_dir, "embeddings")
    return vafile.search(rows, rows.where("vec_id % 50 = 0"))


def op3_nn_descent(spark: SparkSession, sf_dir: str) -> DataFrame:
    return nndescent.link(table(spark, sf_dir, "embeddings"))


def op4_compact_windows(spark: SparkSession, sf_dir: str) -> DataFrame:
    return passages.maximal(passages.find(table(spark, sf_dir, "documents")))


def op5_vector_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack_documents(table(spark, sf_dir, "documents"), vocabulary(), ids=False).drop("ids")


def op6_fourier_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    model = quality.fit(docs, table(spark, sf_dir, "labels"))
    return quality.score(docs, model).select("doc_id", "held_out", "score", "predicted")


def op7_byte_gru(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return langid.predict(docs, langid.fit(docs)).select("doc_id", "held_out", "lang_pred", "score")


def op8_bootstrapped_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pii.report(docs, pii.learn(docs))


def op9_queue_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    return bpe.round_trip_digest(table(spark, sf_dir, "documents"), vocabulary())


def op10_min_max_hashing(spark: SparkSession, sf_dir: str) -> DataFrame:
    return minmax.link(table(spark, sf_dir, "documents"), size=2, percent=80)


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {f.__name__: f for f in (op1_rendezvous, op2_approximation_file, op3_nn_descent, op4_compact_windows, op5_vector_packing, op6_fourier_quality, op7_byte_gru, op8_bootstrapped_pii, op9_queue_bpe, op10_min_max_hashing)}


def _crc32_sql(text: str) -> str:
    """CRC-32 of a text's UTF-8 bytes, folded over its hexadecimal pairs with the usual table."""
    steps = []
    for n in range(256):
        for _ in range(8):
            n = n >> 1 ^ 0xEDB88320 if n & 1 else n >> 1
        steps.append(n)
    pairs = f"list_transform(regexp_extract_all(hex(encode({text})), '..'), lambda p: ('0x' || p)::BIGINT)"
    fold = f"list_reduce({pairs}, lambda a, b: xor(a >> 8, {steps}[(xor(a, b) & 255) + 1]), 4294967295::BIGINT)"
    return f"xor({fold}, 4294967295::BIGINT)"


def oracle_sql() -> dict[str, str]:
    def unit(i):
        return f"(('0x' || substr(md5('shard{i}:' || coalesce(doc_id::VARCHAR, '')), 1, 13))::BIGINT + 0.5) / 4503599627370496.0"

    def pick(n):
        scores = [f"{{'s': 1.0 / -ln({unit(i)}), 'i': {-i}}}" for i in range(n)]
        return f"(-(list_max([{', '.join(scores)}])).i)::INTEGER"

    op1 = f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents),
 r AS (SELECT doc_id, (octet_length(encode(t)) + 1)::BIGINT AS size, {_crc32_sql('t')} AS text_crc32, {pick(SHARDS)} AS shard, {pick(SHARDS + 1)} AS grown_shard FROM d)
SELECT doc_id, size, text_crc32, 'key' AS law, shard,
 row_number() OVER (PARTITION BY shard ORDER BY md5('slot:' || coalesce(doc_id::VARCHAR, '') || ':' || text_crc32 || ':' || size), doc_id) - 1 AS slot, grown_shard
FROM r"""
    usable = "embedding IS NOT NULL AND len(embedding) > 0 AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0"
    op2 = f"""
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(256 * x::DOUBLE)) AS e FROM embeddings WHERE {usable}),
 s AS (SELECT q.vec_id AS query_id, r.vec_id, list_dot_product(q.e, r.e)::BIGINT AS score FROM v q JOIN v r ON q.vec_id % 50 = 0 AND q.vec_id <> r.vec_id),
 o AS (SELECT query_id, row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id)::INTEGER AS rank, vec_id, score FROM s)
SELECT query_id, rank, vec_id, score FROM o WHERE rank <= 5"""
    op3 = f"""
WITH RECURSIVE v AS (SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings WHERE {usable} AND label IS NOT NULL AND list_max(list_transform(embedding, lambda x: abs(x))) > 0),
 l AS (SELECT a.vec_id AS u, b.vec_id AS v FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.93),
 r AS (SELECT vec_id AS u, vec_id AS c FROM embeddings UNION SELECT l.v, r.c FROM r JOIN l ON l.u = r.u),
 m AS (SELECT u AS vec_id, min(c) AS component_id FROM r GROUP BY u)
SELECT m.vec_id, (SELECT count(*) FROM l WHERE l.u = m.vec_id) AS n_links, component_id, m.vec_id = component_id AS kept FROM m"""
    return {"op1_rendezvous": op1, "op2_approximation_file": op2, "op3_nn_descent": op3}
