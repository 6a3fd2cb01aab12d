"""Soft-membership mixing of sources to target weights.

1. A softmax classifier, fitted on a bounded hash-chosen sample of rows whose domain is known
   (documented bound: `sample` rows), predicts domain posteriors from hashed words.  A known
   label counts with weight `trust`, the classifier with the rest; unlabelled rows use the
   classifier alone.
2. Expected tokens of domain d under document rates r are sum_i r_i * tokens_i * p_id.  The
   rates minimise the squared relative miss of the targets plus a small pull to rate 1, by
   projected gradient with momentum over the nonnegative rates, until every domain is within
   `tolerance` of its target or the miss falls no more.  `unmet` names the domains that stay
   outside with their relative miss (empty: none).  One distributed aggregate per step returns as many numbers as there are domains; a document's rate is replayed from
   the history of those gradients, so no state is kept or gathered.
3. copies = floor(rate) plus one more with the probability of the fraction, drawn by hash.

Defined cases.  Null domains are unlabelled; null or empty texts have 0 tokens, rate 1 and
one copy.  Targets of domains that no row has are left out, the others are scaled to all tokens;
negative targets raise.  Without any known domain every rate is 1.  Repeated rows get equal rates.  Domains
are as many as there are distinct labels (a K x features model is held on the driver).
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import hash_strings, lean, split_words, stash

FEATURES = 1024


def _dense(texts) -> tuple[np.ndarray, np.ndarray]:
    """Hashed log word counts of every text, rows of length 1; and the number of words."""
    off, codes, vocab = split_words(texts, lower=True)
    n = len(off) - 1
    slot = (hash_strings(vocab) % np.uint64(FEATURES)).astype(np.int64)
    rows = np.repeat(np.arange(n), np.diff(off))
    x = np.log1p(np.bincount(rows * FEATURES + (slot[codes] if len(vocab) else codes), minlength=n * FEATURES).reshape(n, FEATURES)).astype(np.float32)
    return x / np.maximum(np.linalg.norm(x, axis=1, keepdims=True), 1e-9), np.diff(off)


def _in_slices(texts, size: int = 1000):
    for k in range(0, len(texts), size):
        yield k, _dense(texts.slice(k, size))


def fit_softmax(x: np.ndarray, y: np.ndarray, k: int, l2: float = 1e-3, steps: int = 150) -> np.ndarray:
    """(features + 1) x k weights by gradient descent with momentum; the last row is the bias."""
    x1 = np.column_stack([x, np.ones(len(x), np.float32)])
    w, v = np.zeros((x1.shape[1], k), np.float32), np.zeros((x1.shape[1], k), np.float32)
    hot = np.eye(k, dtype=np.float32)[y]
    for _ in range(steps):
        v = 0.9 * v + (x1.T @ (softmax(x1 @ w) - hot) / len(x) + l2 * w)
        w = w - 1.0 * v
    return w


def softmax(z: np.ndarray) -> np.ndarray:
    e = np.exp(z - z.max(axis=1, keepdims=True))
    return e / e.sum(axis=1, keepdims=True)


def replay(a: np.ndarray, history: list[np.ndarray], step: float, pull: float) -> tuple[np.ndarray, np.ndarray]:
    """Rates after the projected-gradient steps of `history`, and the point of the next gradient.

    a: rows of domain shares (tokens times posterior, relative to the targets)."""
    r = np.ones(len(a))
    look, t = r, 1.0
    for g in history:
        new = np.clip(look - step * (a @ g / np.maximum(a.sum(axis=1), 1e-300) + pull * (look - 1)), 0, None)
        t2 = (1 + np.sqrt(1 + 4 * t * t)) / 2
        look, r, t = new + (t - 1) / t2 * (new - r), new, t2
    return r, look


def target_weights(totals: dict[str, float], temperature: float = 2.0) -> dict[str, float]:
    """Default targets: shares of the domains' tokens to the power 1 / temperature."""
    w = {d: n ** (1 / temperature) for d, n in totals.items() if n > 0}
    return {d: x / sum(w.values()) for d, x in w.items()}


def mix(docs: DataFrame, domain: str = "source", targets: dict[str, float] | None = None, sample: int = 3000, trust: float = 0.9, pull: float = 0.002, steps: int = 96, tolerance: float = 2e-3, seed: int = 11) -> DataFrame:
    """doc_id, tokens, rate, copies, unmet for every row of docs."""
    if targets and (min(targets.values()) < 0 or sum(targets.values()) <= 0):
        raise ValueError("targets must be nonnegative and not all zero")
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col(domain).cast("string").alias("domain"), F.col("text").cast("string").alias("text"))
    known = slim.where("domain IS NOT NULL AND doc_id IS NOT NULL")
    domains = sorted(r[0] for r in known.select("domain").distinct().collect())
    k = len(domains)
    if k == 0:
        return slim.select("doc_id", F.expr("CAST(0 AS BIGINT)").alias("tokens"), F.lit(1.0).alias("rate"), F.lit(1).cast("long").alias("copies"), F.lit("").alias("unmet"))
    index = {d: i for i, d in enumerate(domains)}
    ids = F.broadcast(known.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample))

    @lean
    def featured(batches):
        for batch in batches:
            for at, (x, _) in _in_slices(batch.column(2)):
                part = batch.slice(at, 1000)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([row.astype(np.float16).tobytes() for row in x], pa.binary())], names=["doc_id", "domain", "x"])

    rows = sorted(known.join(ids, "doc_id").select("doc_id", "domain", "text").mapInArrow(featured, "doc_id long, domain string, x binary").collect(), key=lambda r: (r[0], r[1]))
    x = np.stack([np.frombuffer(r[2], np.float16) for r in rows]).astype(np.float32)
    weights = fit_softmax(x, np.array([index[r[1]] for r in rows]), k)

    @lean
    def membership(batches):
        for batch in batches:
            for at, (x, n) in _in_slices(batch.column(2)):
                part = batch.slice(at, 1000)
                p = softmax(x @ weights[:-1] + weights[-1])
                label = np.array([index.get(d, -1) for d in part.column(1).to_pylist()])
                p[label >= 0] = (1 - trust) * p[label >= 0] + trust * np.eye(k, dtype=np.float32)[label[label >= 0]]
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(n, pa.int64()), pa.array([r.astype(np.float32).tobytes() for r in p], pa.binary())], names=["doc_id", "tokens", "posterior"])

    soft = stash(slim.mapInArrow(membership, "doc_id long, tokens long, posterior binary"), "soft")

    def matrix(batch):
        p = np.frombuffer(b"".join(batch.column("posterior").to_pylist()), np.float32).reshape(-1, k)
        return p.astype(float) * batch.column("tokens").to_numpy()[:, None]

    def summed(make) -> np.ndarray:
        """Sum over all rows of what make(matrix) returns, a vector of k numbers a partition."""

        @lean
        def run(batches):
            total = np.zeros(k)
            for batch in batches:
                total += make(matrix(batch))
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(k)), pa.array(total)], names=["d", "v"])

        got = soft.mapInArrow(run, "d long, v double").groupBy("d").agg(F.sum("v").alias("v")).collect()  # k rows
        return np.array([dict(map(tuple, got)).get(d, 0.0) for d in range(k)])

    mass = summed(lambda m: m.sum(axis=0))
    want = targets or target_weights(dict(zip(domains, mass, strict=True)))
    goal = np.array([want.get(d, 0.0) for d in domains])
    goal = np.maximum(goal / max(goal.sum(), 1e-300) * mass.sum(), 1e-9 * max(mass.sum(), 1.0))
    scale = 1 / np.maximum(mass, 1e-9)
    history: list[np.ndarray] = []
    misses: list[float] = []

    def relative(have: np.ndarray) -> np.ndarray:
        return (have - goal * scale) / np.maximum(goal * scale, 1e-9)

    for _ in range(steps):
        have = summed(lambda m: (m * scale).T @ replay(m * scale, history, 0.9, pull)[1])
        miss = have - goal * scale  # of the domain's own mass
        misses.append(float(np.abs(relative(have)).max()))
        if misses[-1] < tolerance or len(misses) > 24 and min(misses[-8:]) > 0.99 * min(misses[:-8]):
            break
        history.append(miss)

    left = relative(summed(lambda m: (m * scale).T @ replay(m * scale, history, 0.9, pull)[0]))
    unmet = ",".join(f"{d}:{x:.4f}" for d, x, g in zip(domains, left, goal, strict=True) if abs(x) >= tolerance and abs(x) * g >= 1e-6 * goal.sum())

    @lean
    def rated(batches):
        for batch in batches:
            m = matrix(batch)
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("tokens"), pa.array(replay(m * scale, history, 0.9, pull)[0])], names=["doc_id", "tokens", "rate"])

    rated_rows = soft.mapInArrow(rated, "doc_id long, tokens long, rate double").withColumn("rate", F.when(F.col("tokens") > 0, F.col("rate")).otherwise(1.0))
    draw = F.pmod(F.xxhash64("doc_id", F.lit(seed)), F.lit(1 << 30)) / float(1 << 30)
    return rated_rows.withColumn("copies", (F.floor("rate") + (draw < F.col("rate") - F.floor("rate")).cast("long")).cast("long")).withColumn("unmet", F.lit(unmet))


def apply_mix(docs: DataFrame, **options) -> DataFrame:
    """docs with each row as often as its copies say; columns unchanged."""
    rates = mix(docs, **options).where("doc_id IS NOT NULL").groupBy(F.col("doc_id").alias("__mix_id")).agg(F.max("copies").alias("__copies"))
    joined = docs.join(rates, F.col("doc_id").cast("long") == F.col("__mix_id"), "left")
    times = F.explode(F.expr("array_repeat(0, CAST(coalesce(__copies, 1) AS INT))")).alias("__nth")
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns], times).drop("__nth")
