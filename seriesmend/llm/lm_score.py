"""Stupid-backoff scoring with count tables partitioned by n-gram hash.

Counts cover all documents; each document is scored by the counts of the others (its own
occurrences are taken off first), so that a text does not vouch for itself.  For a word w
after context c of up to order-1 words:

    S(w | c) = count(c w) / count(c)        if count(c w) > 0
             = discount * S(w | c')         else, c' = c without its first word
    S(w)     = (count(w) or 1/2) / tokens

Plan.  Documents are dealt into blocks by hash.  A block emits its distinct n-grams of every
order with their block counts, packed by hash bucket (pre-aggregated: a frequent n-gram is one
entry per block).  Each bucket sums the count tables and joins the totals back to the blocks
that asked, in the order they were sent; each block then sums log scores per document.  The
count table is never collected or broadcast; blocks and buckets grow in number with the input.

Defined cases.  Null or wordless texts have 0 tokens and score null.  Repeated rows are
separate documents.  An empty table gives an empty result.  Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import hash_strings, mix64, n_partitions, split_words, stash


def _ngrams(texts, order: int) -> tuple[np.ndarray, list[np.ndarray]]:
    """Word offsets, and for each order n a hash per word position: the n words that end there.

    Positions with fewer than n words before them in the text hold 0 (no such n-gram)."""
    off, codes, vocab = split_words(texts, lower=True)
    words = hash_strings(vocab)[codes] if len(vocab) else np.zeros(0, np.uint64)
    start = np.repeat(off[:-1], np.diff(off))
    pos = np.arange(len(words)) - start
    out, rolled = [words], words
    with np.errstate(over="ignore"):
        for n in range(2, order + 1):
            rolled = mix64(np.concatenate([np.zeros(1, np.uint64), rolled[:-1]])[: len(words)] * np.uint64(0x100000001B3) + words)
            out.append(np.where(pos >= n - 1, np.maximum(rolled, np.uint64(1)), np.uint64(0)))
    return off, out


def _distinct(grams: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Sorted distinct hashes of all orders and their counts in the block."""
    h, n = np.unique(np.concatenate(grams), return_counts=True)
    live = h != 0
    return h[live], n[live]


def _bucket_edges(h: np.ndarray, buckets: int) -> np.ndarray:
    """Where each bucket (an equal range of hashes) begins in the sorted hashes."""
    edge = [(k << 64) // buckets for k in range(buckets)]
    return np.concatenate([np.searchsorted(h, np.array(edge, np.uint64)), [len(h)]])


def score(docs: DataFrame, order: int = 2, discount: float = 0.4, chars_per_block: int = 8_000_000) -> DataFrame:
    """doc_id, n_tokens, n_backoff, logprob (sum of log10 S), score (mean) per row of docs."""
    spark = docs.sparkSession
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(F.col("text").cast("string"), F.lit("")).alias("text"))
    size = slim.agg(F.sum(F.octet_length("text"))).first()[0] or 0
    blocks = max(n_partitions(spark), -(-size // chars_per_block))
    buckets = blocks
    dealt = slim.withColumn("block", F.pmod(F.xxhash64("doc_id", F.octet_length("text")), F.lit(blocks)).cast("int")).repartition(blocks, "block")

    def ask(table: pa.Table) -> pa.Table:
        block = table.column("block")[0].as_py()
        _, grams = _ngrams(table.column("text"), order)
        h, n = _distinct(grams)
        cut = _bucket_edges(h, buckets)
        full = np.flatnonzero(cut[1:] > cut[:-1])
        n32 = n.astype(np.uint32)
        return pa.table({
            "block": pa.array(np.full(len(full), block), pa.int32()), "bucket": pa.array(full, pa.int32()),
            "hashes": pa.array([h[cut[k] : cut[k + 1]].tobytes() for k in full], pa.binary()), "counts": pa.array([n32[cut[k] : cut[k + 1]].tobytes() for k in full], pa.binary()),
            "tokens": pa.array(np.full(len(full), len(grams[0])), pa.int64()),
        })

    def total(table: pa.Table) -> pa.Table:
        hashes = [np.frombuffer(x, np.uint64) for x in table.column("hashes").to_pylist()]
        counts = np.concatenate([np.frombuffer(x, np.uint32) for x in table.column("counts").to_pylist()])
        seen, inv = np.unique(np.concatenate(hashes), return_inverse=True)
        sums = np.bincount(inv, counts, len(seen)).astype(np.int64)[inv]
        cut = np.cumsum([0, *map(len, hashes)])
        return pa.table({"block": table.column("block"), "bucket": table.column("bucket"), "totals": pa.array([sums[a:b].tobytes() for a, b in zip(cut[:-1], cut[1:], strict=True)], pa.binary())})

    asked = dealt.groupBy("block").applyInArrow(ask, "block int, bucket int, hashes binary, counts binary, tokens long")
    answers = stash(asked.drop("tokens").groupBy("bucket").applyInArrow(total, "block int, bucket int, totals binary"), "ngram-totals")
    tokens = slim.agg(F.sum(F.expr("coalesce(regexp_count(text, r'[^\\x20\\x09-\\x0D]+'), 0)"))).first()[0] or 0

    def finish(table: pa.Table, replies: pa.Table) -> pa.Table:
        kind = pa.schema([("doc_id", pa.int64()), ("n_tokens", pa.int64()), ("n_backoff", pa.int64()), ("logprob", pa.float64())])
        if table.num_rows == 0:
            return kind.empty_table()
        off, grams = _ngrams(table.column("text"), order)
        h, _ = _distinct(grams)
        by = sorted(zip(replies.column("bucket").to_pylist(), replies.column("totals").to_pylist(), strict=True))
        sums = np.concatenate([np.frombuffer(t, np.int64) for _, t in by]) if by else np.zeros(0, np.int64)
        rows = np.repeat(np.arange(len(off) - 1), np.diff(off))
        others, m = [], max(len(h), 1)
        for g in grams:  # counts of each position's n-gram in the other documents
            live = g != 0
            at = np.searchsorted(h, g[live])
            _, inv, mine = np.unique(rows[live] * m + at, return_inverse=True, return_counts=True)
            c = np.zeros(len(g), np.int64)
            c[live] = sums[at] - mine[inv]
            others.append(c)
        length = np.diff(off)
        rest = np.maximum(tokens - length, 1)[rows]
        logs = np.log10(np.where(others[0] > 0, others[0], 0.5)) - np.log10(rest)
        used = np.zeros(len(rows), np.int64)
        first = np.ones(len(rows), bool)
        first[1:] = rows[1:] != rows[:-1]
        for n in range(2, order + 1):
            context = np.concatenate([[0], others[n - 2][:-1]])[: len(rows)]
            has, possible = others[n - 1] > 0, grams[n - 1] != 0
            logs = np.where(has, np.log10(np.maximum(others[n - 1], 1)) - np.log10(np.maximum(context, 1)), np.where(possible, np.log10(discount) + logs, logs))
            used += possible & ~has
        return pa.table([table.column("doc_id"), pa.array(length, pa.int64()), pa.array(np.bincount(rows, used > 0, len(length)).astype(np.int64)), pa.array(np.bincount(rows, logs, len(length)))], schema=kind)

    scored = dealt.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(finish, "doc_id long, n_tokens long, n_backoff long, logprob double")
    return scored.withColumn("score", F.when(F.col("n_tokens") > 0, F.col("logprob") / F.col("n_tokens")))


ORACLE_SQL = r"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, lower_ascii AS text FROM (SELECT doc_id, translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS lower_ascii FROM documents)),
w AS (SELECT r, doc_id, unnest(l) AS w, generate_subscripts(l, 1) AS i FROM (SELECT r, doc_id, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS l FROM d)),
b AS (SELECT r, w, i, lag(w) OVER (PARTITION BY r ORDER BY i) AS p FROM w),
own AS (SELECT r, count(*) AS n FROM w GROUP BY r),
t AS (SELECT count(*) AS n FROM w),
u1 AS (SELECT w, count(*) AS c FROM w GROUP BY w), u2 AS (SELECT r, w, count(*) AS c FROM w GROUP BY r, w),
b1 AS (SELECT p, w, count(*) AS c FROM b WHERE p IS NOT NULL GROUP BY p, w), b2 AS (SELECT r, p, w, count(*) AS c FROM b WHERE p IS NOT NULL GROUP BY r, p, w),
j AS (
  SELECT b.r, b.p, u1.c - u2.c AS cw, b1.c - b2.c AS cb, v1.c - v2.c AS cp, greatest(t.n - own.n, 1) AS rest
  FROM b JOIN u1 ON u1.w = b.w JOIN u2 ON u2.r = b.r AND u2.w = b.w JOIN own ON own.r = b.r CROSS JOIN t
  LEFT JOIN b1 ON b1.p = b.p AND b1.w = b.w LEFT JOIN b2 ON b2.r = b.r AND b2.p = b.p AND b2.w = b.w
  LEFT JOIN u1 v1 ON v1.w = b.p LEFT JOIN u2 v2 ON v2.r = b.r AND v2.w = b.p),
s AS (SELECT r, count(*) AS n, count(*) FILTER (p IS NOT NULL AND cb = 0) AS k,
  sum(CASE WHEN cb > 0 THEN log10(cb) - log10(greatest(cp, 1)) ELSE (CASE WHEN p IS NULL THEN 0 ELSE log10(0.4) END) + log10(CASE WHEN cw > 0 THEN cw ELSE 0.5 END) - log10(rest) END) AS lp FROM j GROUP BY r)
SELECT d.doc_id, coalesce(s.n, 0)::BIGINT AS n_tokens, coalesce(s.k, 0)::BIGINT AS n_backoff, round(coalesce(s.lp, 0), 4) AS logprob, round(s.lp / s.n, 5) AS score
FROM d LEFT JOIN s ON s.r = d.r
"""
