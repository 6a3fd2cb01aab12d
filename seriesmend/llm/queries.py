"""Thin registered queries of the training-data operators, with production parameters."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import langid, lm_score, mixing, near_dedup, packing, pii, quality, token_store, topk, toxicity
from .common import table


def op1_lm_score(spark, sf_dir):
    d = lm_score.score(table(spark, sf_dir, "documents"), order=2)
    return d.select("doc_id", "n_tokens", "n_backoff", F.round("logprob", 4).alias("logprob"), F.round(F.col("logprob") / F.nullif(F.col("n_tokens"), F.lit(0)), 5).alias("score"))


def op2_pii(spark, sf_dir):
    return pii.find_pii(table(spark, sf_dir, "documents"))


def op3_best_fit_packing(spark, sf_dir):
    from seriesmend import _tokenizer_assets

    return packing.sequences(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))


def op4_bit_sliced_topk(spark, sf_dir):
    return topk.top_k(table(spark, sf_dir, "embeddings"), F.expr("vec_id % 20 = 0"), k=20)


def op5_minhash_dedup(spark, sf_dir):
    return near_dedup.near_duplicates(table(spark, sf_dir, "documents"), w=2, percent=80)


def op6_quality_divergence(spark, sf_dir):
    return quality.quality(table(spark, sf_dir, "documents"))


def op7_toxicity_ordinal(spark, sf_dir):
    return toxicity.severity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def op8_soft_mixing(spark, sf_dir):
    return mixing.mix(table(spark, sf_dir, "documents"), domain="source")


def op9_token_store(spark, sf_dir):
    from seriesmend import _tokenizer_assets

    folder = token_store.write_store(table(spark, sf_dir, "documents"), _tokenizer_assets.path("word_bpe_49k.json"))
    return token_store.read_back(spark, folder)


def op10_language_id(spark, sf_dir):
    return langid.identify(table(spark, sf_dir, "documents")).select("doc_id", "held_out", "lang_pred", "score", "ambiguous")


def pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


QUERIES = {f.__name__: f for f in (op1_lm_score, op2_pii, op3_best_fit_packing, op4_bit_sliced_topk, op5_minhash_dedup, op6_quality_divergence, op7_toxicity_ordinal, op8_soft_mixing, op9_token_store, op10_language_id, pipeline)}

_MINHASH_SQL = r"""
WITH d AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS l FROM documents),
g AS (SELECT DISTINCT doc_id, CASE WHEN len(l) = 1 THEN l[1] ELSE s END AS s FROM (SELECT doc_id, l, unnest(CASE WHEN len(l) >= 2 THEN list_transform(range(1, len(l)), lambda i: l[i] || ' ' || l[i + 1]) WHEN len(l) = 1 THEN ['-'] ELSE [] END) AS s FROM d)),
n AS (SELECT doc_id, count(*) AS n FROM g GROUP BY doc_id),
p AS (SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS shared FROM g a JOIN g b ON a.s = b.s AND a.doc_id <> b.doc_id GROUP BY 1, 2),
e AS (SELECT a, b FROM p JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * shared >= 80 * (x.n + y.n - shared)),
r AS (WITH RECURSIVE r(a, b) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.a, e.b FROM r JOIN e ON e.a = r.b) SELECT a, min(b) AS c FROM r GROUP BY a)
SELECT d.doc_id, coalesce(n.n, 0)::BIGINT AS n_shingles, r.c AS component_id, d.doc_id = r.c AS kept FROM d LEFT JOIN n USING (doc_id) JOIN r ON r.a = d.doc_id
"""

ORACLE_SQL = {"op1_lm_score": lm_score.ORACLE_SQL, "op4_bit_sliced_topk": topk.ORACLE_SQL, "op5_minhash_dedup": _MINHASH_SQL}
