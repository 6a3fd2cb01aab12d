"""Language identification by error-correcting output codes.

Every language gets a codeword; one binary linear classifier over byte n-grams of words
predicts each bit.  Decoding weighs each bit by the reliability its classifier showed in the
fit and chooses the codeword of least loss; the score is the share of the softmax of negative
losses, and a document is ambiguous when the runner-up is close.

Bounded fit.  At most `per_lang` documents of each language, chosen by hash of doc_id among
those that `trainable` admits, are turned into n-gram frequencies on the executors and fitted
on the driver.  Predictions read whole texts and nothing else.

Defined cases.  Null texts and texts without a letter are `und` with score 0; so is everything
when no language was learned.  With one language learned, it is the answer to every text with
letters.  Repeated rows give repeated results; extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import lean, mix64, sample_ids, split_words

SLOTS = 1 << 12
_TRIM = ".,!?;:()[]{}\"'`*$%&#|<>0123456789"


def ngram_slots(vocab: pa.Array) -> tuple[np.ndarray, np.ndarray]:
    """(word index, slot) of all byte 1- to 4-grams of the words, each padded with blanks."""
    joined = pc.binary_join_element_wise(pa.scalar(b" ", pa.large_binary()), vocab.cast(pa.large_binary()), pa.scalar(b" ", pa.large_binary()), pa.scalar(b"", pa.large_binary())) if len(vocab) else pa.array([], pa.large_binary())
    off = np.frombuffer(joined.buffers()[1], np.int64)[: len(vocab) + 1] if len(vocab) else np.zeros(1, np.int64)
    data = np.frombuffer(joined.buffers()[2] or b"", np.uint8)[: off[-1]].astype(np.uint64) if len(vocab) else np.zeros(0, np.uint64)
    word = np.repeat(np.arange(len(vocab)), np.diff(off))
    words, slots, code = [], [], np.zeros(len(data), np.uint64)
    for n in range(1, 5):
        m = len(data) - n + 1
        if m <= 0:
            break
        code = code[:m] * np.uint64(256) + data[n - 1 :][:m]
        ok = word[:m] == word[n - 1 :][:m]
        with np.errstate(over="ignore"):
            slots.append((mix64(code[ok] * np.uint64(8) + np.uint64(n)) % np.uint64(SLOTS)).astype(np.int64))
        words.append(word[:m][ok])
    return (np.concatenate(words), np.concatenate(slots)) if words else (np.zeros(0, np.int64), np.zeros(0, np.int64))


def _frequencies(texts) -> np.ndarray:
    """Square roots of n-gram shares, a row of length 1 per text."""
    off, codes, vocab = split_words(texts, lower=True, strip=_TRIM)
    word, slot = ngram_slots(vocab)
    order = np.searchsorted(word[np.argsort(word, kind="stable")], np.arange(len(vocab) + 1))
    slot = slot[np.argsort(word, kind="stable")]
    out = np.zeros((len(off) - 1, SLOTS), np.float32)
    for i, (a, b) in enumerate(zip(off[:-1], off[1:], strict=True)):
        w, n = np.unique(codes[a:b], return_counts=True)
        size = order[w + 1] - order[w]
        at = np.repeat(order[w] - np.concatenate([[0], np.cumsum(size)[:-1]]), size) + np.arange(size.sum())
        if len(at):
            out[i] = np.bincount(slot[at], np.repeat(n, size), SLOTS) / np.dot(n, size)
    return out


def codewords(k: int, extra: int = 6, seed: int = 3) -> np.ndarray:
    """k distinct codewords of +-1: all splits for few languages, else well-spread random bits."""
    if k <= 1:
        return np.ones((k, 0), np.float32)
    if k <= 5:
        bits = [[1 if (s >> i) & 1 or i == 0 else -1 for i in range(k)] for s in range(0, 1 << k, 2)]
        return np.array([b for b in bits if min(b) < 0], np.float32).T
    rng, best = np.random.default_rng(seed), None
    length = int(np.ceil(10 * np.log2(k))) + extra
    for _ in range(200):
        code = rng.choice([-1.0, 1.0], (k, length)).astype(np.float32)
        code = code[:, np.abs(code.sum(axis=0)) < k]
        near = min(int((a != b).sum()) for i, a in enumerate(code) for b in code[:i])
        if best is None or near > best[0]:
            best = (near, code)
    return best[1]


class CodeModel:
    """Languages, their codewords, n-gram weights per bit and the bits' reliabilities."""

    def __init__(self, langs: list[str], code: np.ndarray, weights: np.ndarray, bias: np.ndarray, trust: np.ndarray):
        self.langs, self.code, self.weights, self.bias, self.trust = langs, code, weights, bias, trust

    def margins(self, texts) -> np.ndarray:
        """Bit margins of each text: word scores are summed, each word scored once a batch."""
        off, codes, vocab = split_words(texts, lower=True, strip=_TRIM)
        word, slot = ngram_slots(vocab)
        bits = self.weights.shape[1]
        score = np.stack([np.bincount(word, self.weights[slot, b], len(vocab)) for b in range(bits)], axis=1).astype(np.float32) if len(vocab) else np.zeros((0, bits), np.float32)
        grams = np.bincount(word, minlength=len(vocab))
        rows = np.repeat(np.arange(len(off) - 1), np.diff(off))
        n = np.maximum(np.bincount(rows, grams[codes], len(off) - 1), 1)
        total = np.stack([np.bincount(rows, score[codes, b], len(off) - 1) for b in range(bits)], axis=1) if bits else np.zeros((len(off) - 1, 0))
        return total / n[:, None] + self.bias

    def decode(self, margins: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Index of the nearest codeword, its score, and the gap to the next."""
        k = len(self.langs)
        loss = np.stack([(self.trust * np.logaddexp(0, -np.clip(margins, -30, 30) * self.code[c])).sum(axis=1) for c in range(k)], axis=1)
        e = np.exp(loss.min(axis=1, keepdims=True) - loss)
        p = e / e.sum(axis=1, keepdims=True)
        top = np.sort(p, axis=1)
        return p.argmax(axis=1), p.max(axis=1), top[:, -1] - (top[:, -2] if k > 1 else 0)


def fit_bits(x: np.ndarray, y: np.ndarray, code: np.ndarray, steps: int = 300, l2: float = 1e-6) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Logistic classifiers of all bits at once; rows are weighted so that languages count alike."""
    goal = code[y]
    weight = (1 / np.bincount(y, minlength=len(code)))[y][:, None] / len(code)
    scale = np.maximum(x.std(axis=0), 1e-4)
    xs = x / scale
    # With fewer rows than features, every step stays in the span of the rows: rows are weighted, not features.
    by_rows = len(xs) < xs.shape[1]
    m = xs @ xs.T if by_rows else xs
    c, b, v, vb = np.zeros((m.shape[1], code.shape[1]), np.float32), np.zeros(code.shape[1]), 0.0, 0.0
    rate = np.float32(1.0 / max(1.0, float(np.einsum("ij,ij->", xs, xs)) / len(xs) / 4))
    for _ in range(steps):
        slope = -goal * weight / (1 + np.exp(np.clip(goal * (m @ c + b), -30, 30)))
        pull = slope.astype(np.float32)
        v, vb = np.float32(0.9) * v + (pull if by_rows else xs.T @ pull) + np.float32(l2) * c, 0.9 * vb + slope.sum(axis=0)
        c, b = c - rate * v, b - rate * vb
    w = xs.T @ c if by_rows else c
    right = (weight * (goal * (xs @ w + b) > 0)).sum(axis=0)
    trust = np.maximum(2 * right - 1, 0.05)
    return (w / scale[:, None]).astype(np.float32), b, trust / trust.mean()


def fit(docs: DataFrame, per_lang: int = 400) -> CodeModel:
    """docs: the rows to learn from (doc_id, text, lang)."""
    named = docs.where("lang IS NOT NULL AND text IS NOT NULL AND doc_id IS NOT NULL").select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"), F.col("lang").cast("string").alias("lang"))
    langs = sorted(r[0] for r in named.select("lang").distinct().collect())
    if not langs:
        return CodeModel([], codewords(0), np.zeros((SLOTS, 0), np.float32), np.zeros(0), np.zeros(0))
    picked = None
    for lang in langs:
        some = sample_ids(named.where(F.col("lang") == lang), per_lang)
        picked = some if picked is None else picked.unionByName(some)

    @lean
    def run(batches):
        for batch in batches:
            for k in range(0, batch.num_rows, 200):
                part = batch.slice(k, 200)
                yield pa.RecordBatch.from_arrays([part.column(0), part.column(1), pa.array([r.astype(np.float16).tobytes() for r in _frequencies(part.column(2))], pa.binary())], names=["doc_id", "lang", "x"])

    rows = sorted(named.join(F.broadcast(picked.distinct()), "doc_id").select("doc_id", "lang", "text").mapInArrow(run, "doc_id long, lang string, x binary").collect(), key=lambda r: (r[0], r[1]))
    x = np.stack([np.frombuffer(r[2], np.float16) for r in rows]).astype(np.float32)
    y = np.array([langs.index(r[1]) for r in rows])
    code = codewords(len(langs))
    if len(langs) == 1:
        return CodeModel(langs, code, np.zeros((SLOTS, 0), np.float32), np.zeros(0), np.zeros(0))
    return CodeModel(langs, code, *fit_bits(x, y, code))


def predict(docs: DataFrame, model: CodeModel, gap: float = 0.2) -> DataFrame:
    """doc_id, lang_pred, score, ambiguous for every row of docs."""
    names = np.array([*model.langs, "und"], object)

    @lean
    def run(batches):
        for batch in batches:
            texts = batch.column(1)
            letters = pc.fill_null(pc.match_substring_regex(texts.cast(pa.large_string()), r"\p{L}"), False).to_numpy(zero_copy_only=False)
            if len(model.langs) == 0:
                best, score, lead = np.zeros(len(texts), int), np.zeros(len(texts)), np.zeros(len(texts))
                letters = np.zeros(len(texts), bool)
            elif len(model.langs) == 1:
                best, score, lead = np.zeros(len(texts), int), np.ones(len(texts)), np.ones(len(texts))
            else:
                best, score, lead = model.decode(model.margins(texts))
            best = np.where(letters, best, len(model.langs))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(names[best].tolist(), pa.string()), pa.array(np.where(letters, np.clip(score, 0, 1), 0.0)), pa.array(np.where(letters, lead < gap, True))], names=["doc_id", "lang_pred", "score", "ambiguous"])

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, lang_pred string, score double, ambiguous boolean")


HELD_OUT = "crc32(CAST(CAST(doc_id AS STRING) AS BINARY)) % 5 = 0"


def identify(docs: DataFrame, per_lang: int = 400) -> DataFrame:
    """Learn from the rows that are not held out and predict every row."""
    model = fit(docs.where(f"NOT ({HELD_OUT})"), per_lang)
    return predict(docs, model).withColumn("held_out", F.coalesce(F.expr(HELD_OUT), F.lit(False)))
