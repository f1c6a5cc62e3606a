"""The queries of this folder's operators, with the SQL for those that SQL can express."""

from pyspark.sql import functions as F

from blockpar.llm import embedding_dup, lm_scoring, mixing, pii, top_k, toxicity
from blockpar.llm.common import read
from blockpar.llm.lang_id import identify, train
from blockpar.llm.near_dup import duplicates
from blockpar.llm.packing import pack
from blockpar.llm.sharding import shards

SHARD_BYTES = 1 << 20
WINDOW_TOKENS = 2048
TOP_K = 10
#: Domains of the labelled table: quality and toxicity together. Mostly clean text is wanted, and a little of the rest.
DOMAIN_WEIGHTS = {"quality 1, toxic 0": 0.945, "quality 0, toxic 0": 0.05, "quality 1, toxic 1": 0.0025, "quality 0, toxic 1": 0.0025}


def domain():
    return F.expr("concat('quality ', quality, ', toxic ', toxic)")


def op1_lm_scoring(spark, sf_dir):
    return lm_scoring.score(read(spark, sf_dir, "documents"))


def op2_top_k_search(spark, sf_dir):
    return top_k.search(read(spark, sf_dir, "documents"), read(spark, sf_dir, "benchmark"), TOP_K)


def op3_sharding(spark, sf_dir):
    return shards(read(spark, sf_dir, "documents"), SHARD_BYTES)


def op4_mixing(spark, sf_dir):
    return mixing.mix(read(spark, sf_dir, "documents"), read(spark, sf_dir, "labels"), domain(), DOMAIN_WEIGHTS)


def op5_minhash_near_dup(spark, sf_dir):
    return duplicates(read(spark, sf_dir, "documents"))


def op6_pii(spark, sf_dir):
    docs = read(spark, sf_dir, "documents")
    return pii.spans(docs, pii.train(docs))


def op7_packing(spark, sf_dir):
    return pack(read(spark, sf_dir, "documents"), WINDOW_TOKENS)


def op8_embedding_near_dup(spark, sf_dir):
    return embedding_dup.duplicates(read(spark, sf_dir, "embeddings"))


def op9_language_id(spark, sf_dir):
    docs = read(spark, sf_dir, "documents")
    return identify(docs, train(docs))


def op10_toxicity(spark, sf_dir):
    docs = read(spark, sf_dir, "documents")
    return toxicity.scores(docs, toxicity.train(docs, read(spark, sf_dir, "labels")))


QUERIES = {f.__name__: f for f in (op1_lm_scoring, op2_top_k_search, op3_sharding, op4_mixing, op5_minhash_near_dup, op6_pii, op7_packing, op8_embedding_near_dup, op9_language_id, op10_toxicity)}

SQL = {
    "op2_top_k_search": rf"""
        WITH w AS (
            SELECT doc_id, unnest(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+')) AS term FROM documents),
        l AS (SELECT doc_id, count(*) AS len FROM w GROUP BY 1),
        a AS (SELECT (SELECT count(*) FROM documents) AS n, (SELECT count(*) FROM w) / (SELECT count(*) FROM documents) AS mean),
        q AS (
            SELECT DISTINCT item_id, unnest(regexp_extract_all(lower(text), '[\p{{L}}\p{{N}}]+')) AS term FROM benchmark),
        p AS (
            SELECT doc_id, term, count(*) AS tf, count(*) OVER (PARTITION BY term) AS df
            FROM w WHERE term IN (SELECT term FROM q) GROUP BY 1, 2),
        s AS (
            SELECT p.doc_id, p.term, floor(
                1000 * ln(1 + (n - df + 0.5::DOUBLE) / (df + 0.5::DOUBLE)) * (tf * 2.2::DOUBLE)
                / (tf + 1.2::DOUBLE * (0.25::DOUBLE + 0.75::DOUBLE * len / mean)))::BIGINT AS weight
            FROM p JOIN l USING (doc_id), a),
        r AS (
            SELECT item_id, doc_id, sum(weight)::BIGINT AS score FROM q JOIN s USING (term) GROUP BY 1, 2 HAVING sum(weight) > 0)
        SELECT item_id, row_number() OVER (PARTITION BY item_id ORDER BY score DESC, doc_id) AS rank, doc_id, score
        FROM r QUALIFY rank <= {TOP_K}""",
    "op3_sharding": f"""
        WITH d AS (
            SELECT doc_id, coalesce(strlen(text), 0)::BIGINT AS n,
                   ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h
            FROM documents),
        t AS (
            SELECT b AS depth, h >> (60 - b) AS bucket, sum(n)::BIGINT AS total
            FROM d, (SELECT unnest(range(0, 40)) AS b) GROUP BY ALL),
        f AS (
            SELECT d.doc_id, d.n, min_by(t.bucket, t.depth) AS bucket, min(t.depth) AS depth, min_by(t.total, t.depth) AS total
            FROM d JOIN t ON d.h >> (60 - t.depth) = t.bucket
            WHERE t.total <= {SHARD_BYTES} GROUP BY ALL)
        SELECT doc_id, n AS n_bytes, CASE WHEN depth = 0 THEN '' ELSE right(lpad(bin(bucket), 64, '0'), depth::INT) END AS shard,
               depth::BIGINT AS depth, 0::BIGINT AS page, total AS shard_bytes
        FROM f""",
}
