"""Toxicity severity by cumulative-link (proportional-odds) regression on sparse words.

Model.  P(grade > k) = sigmoid(w . x - cut_k): one weight vector shared by all ordered cuts.
x holds log(1 + count) of selected words and word beginnings (lower case, punctuation
trimmed).  They are selected by a likelihood-ratio test on document frequencies, which Spark
counts; the driver gets the selected features and their counts alone.

Bounded fit.  At most `per_class` labelled documents of each toxic class, chosen by hash of
doc_id, are used for fitting (documented bound: 2 x 1500 documents, `max_words` features);
scoring covers every whole text.  The threshold on P(grade > 0) is the one of fewest errors
over all labelled documents: those outside the sample by the model's score, those inside by
the score of a model of the other half; one aggregate counts score bins by label.

Grades: 0 not toxic.  The labels table knows no degrees, so grades 1 and 2 are degrees of
evidence, not of human judgement: a toxic document is graded by the amount of evidence words
that the other half of the sample selects, up to the median or above it, so that no document
is graded by words it helped to select.  Without both classes in the sample there is no
model: p_toxic and severity are 0 and nothing is rejected.

Defined cases.  Null or wordless texts score as an empty text.  Repeated rows give repeated
results; of several rows of a sampled doc_id one is fitted.  Label rows with null toxic are no
evidence; several labels of a doc_id count as toxic when one is.  Extra columns are ignored by
`severity` and kept by `drop_toxic`.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import give_back, hash_strings, lean, mix64, sample_ids, sliced, split_words, stash

_TRIM = ".,!?;:()[]{}\"'`*$%&#|<>"


#: Texts whose features are counted at once.
SLICE = 2000
#: Besides whole words, their beginnings of these lengths are features (0: the word).
STEMS = (0, 4, 5, 6, 7, 8)


def _stem_hashes(vocab: pa.Array):
    """(words that have it, hash) of every feature kind, for the distinct words of a batch."""
    size = pc.utf8_length(vocab)
    for k in STEMS:
        has = np.ones(len(vocab), bool) if k == 0 else pc.greater(size, k).to_numpy(zero_copy_only=False)
        part = vocab if k == 0 else pc.utf8_slice_codeunits(vocab, 0, k)
        coded = part.dictionary_encode()
        h = hash_strings(coded.dictionary)[coded.indices.to_numpy()] if len(vocab) else np.zeros(0, np.uint64)
        yield has, mix64(h ^ np.uint64(k * 0x9E3779B9))


def _counts(texts, only: np.ndarray | None = None):
    """(row, feature hash, count) triples of the batch; only: sorted features of interest."""
    off, codes, vocab = split_words(texts, strip=_TRIM, fold=True)
    rows = np.repeat(np.arange(len(off) - 1), np.diff(off))
    out = []
    for has, h in _stem_hashes(vocab):
        if only is not None and len(vocab):
            at = np.minimum(np.searchsorted(only, h), len(only) - 1)
            has = has & (only[at] == h)
        live = has[codes] if len(vocab) else np.zeros(0, bool)
        seen, code = np.unique(h, return_inverse=True)
        pair, n = np.unique(rows[live] * max(len(seen), 1) + code[codes[live]], return_counts=True)
        out.append((pair // max(len(seen), 1), seen[pair % max(len(seen), 1)], n))
    rows, words, n = (np.concatenate([o[i] for o in out]) for i in range(3))
    order = np.argsort(rows, kind="stable")
    return rows[order], words[order], n[order]


_BAG = "doc_id long, grade int, words binary, counts binary"


def _bags(only: np.ndarray | None = None):
    """Word hashes and counts of every row (doc_id, grade, text) as bytes."""

    @lean
    def run(batches):
        for batch in sliced(batches, SLICE):
            rows, words, n = _counts(batch.column(2), only)
            cut = np.searchsorted(rows, np.arange(batch.num_rows + 1))
            spans = list(zip(cut[:-1], cut[1:], strict=True))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([words[a:b].tobytes() for a, b in spans], pa.binary()), pa.array([n[a:b].astype(np.int32).tobytes() for a, b in spans], pa.binary())], names=["doc_id", "grade", "words", "counts"])

    return run


def _half(ids):
    """The half of the sample that a document is in."""
    return ids // 3 % 2


@lean
def _frequencies(batches):
    """Documents that hold a feature, by half and class: (word, n00, n01, n10, n11) a batch."""
    for batch in sliced(batches, 500):
        words = [np.frombuffer(w, np.uint64) for w in batch.column("words").to_pylist()]
        cell = 2 * _half(batch.column("doc_id").to_numpy()) + (batch.column("grade").to_numpy() > 0)
        seen, inv = np.unique(np.concatenate(words), return_inverse=True)
        owner = np.repeat(cell, [len(w) for w in words])
        yield pa.RecordBatch.from_arrays([pa.array(seen.view(np.int64)), *[pa.array(np.bincount(inv[owner == c], minlength=len(seen))) for c in range(4)]], names=["word", "n00", "n01", "n10", "n11"])


def _gain_sql(df1: str, df0: str, n1: int, n0: int) -> str:
    """Likelihood-ratio statistic of a feature's presence against the class."""
    cells = [(df1, n1, f"({df1} + {df0})"), (df0, n0, f"({df1} + {df0})"), (f"({n1} - {df1})", n1, f"({n1 + n0} - {df1} - {df0})"), (f"({n0} - {df0})", n0, f"({n1 + n0} - {df1} - {df0})")]
    return "2 * (" + " + ".join(f"{o} * ln(greatest({o}, 1) / greatest({n} * {m} / {n1 + n0}D, 1e-9D))" for o, n, m in cells) + ")"


class CumulativeLink:
    """Ordered grades with shared weights; `words` (sorted hashes) index the weights."""

    def __init__(self, words: np.ndarray, weights: np.ndarray, cuts: np.ndarray):
        self.words, self.weights, self.cuts = words, weights, cuts

    def exceed(self, z: np.ndarray) -> np.ndarray:
        """P(grade > k) for each k, one column per cut."""
        return 1 / (1 + np.exp(-np.clip(z[:, None] - self.cuts[None, :], -40, 40)))

    def score(self, texts) -> np.ndarray:
        n = len(texts)
        if len(self.words) == 0:
            return np.zeros(n)
        rows, words, count = _counts(texts, self.words)
        return np.bincount(rows, self.weights[np.searchsorted(self.words, words)] * np.log1p(count), n).astype(float)  # counts of nothing are whole numbers


def fit_cumulative_link(x: np.ndarray, grade: np.ndarray, l2: float = 0.01, steps: int = 400) -> tuple[np.ndarray, np.ndarray]:
    """Weights and increasing cuts by accelerated gradient descent on the mean log loss."""
    levels = int(grade.max())
    share = np.array([(grade > k).mean() for k in range(levels)])
    base = -np.log(share / (1 - share))
    theta = np.concatenate([np.zeros(x.shape[1]), base[:1], np.log(np.maximum(np.diff(base), 1e-2))])
    moment, rate, n = np.zeros_like(theta), 0.3, len(grade)
    m2 = np.zeros_like(theta)
    for step in range(1, steps + 1):
        w, raw = theta[: x.shape[1]], theta[x.shape[1] :]
        cuts = raw[0] + np.concatenate([[0], np.cumsum(np.exp(raw[1:]))])
        z = x @ w
        top = np.column_stack([np.ones(n), 1 / (1 + np.exp(-np.clip(z[:, None] - cuts, -40, 40))), np.zeros(n)])
        p = np.maximum(top[np.arange(n), grade] - top[np.arange(n), grade + 1], 1e-12)
        slope = top * (1 - top)  # derivative of P(grade > k) by z
        dz = (slope[np.arange(n), grade] - slope[np.arange(n), grade + 1]) / p
        dcut = np.zeros(levels)
        for k in range(levels):
            dcut[k] = np.sum(np.where(grade == k, slope[:, k + 1] / p, 0) - np.where(grade == k + 1, slope[:, k + 1] / p, 0))
        tail = np.cumsum(dcut[::-1])[::-1]
        grad = -np.concatenate([x.T @ dz, tail[:1], tail[1:] * np.exp(raw[1:])]) / n
        grad[: x.shape[1]] += l2 * w
        moment, m2 = 0.9 * moment + 0.1 * grad, 0.99 * m2 + 0.01 * grad**2
        theta = theta - rate * (1 - step / steps) * (moment / (1 - 0.9**step)) / (np.sqrt(m2 / (1 - 0.99**step)) + 1e-8)
    raw = theta[x.shape[1] :]
    return theta[: x.shape[1]], raw[0] + np.concatenate([[0], np.cumsum(np.exp(raw[1:]))])


def graded(labels: DataFrame) -> DataFrame:
    """doc_id, grade (0 or 1) of every labelled document."""
    return labels.where("toxic IS NOT NULL AND doc_id IS NOT NULL").groupBy(F.col("doc_id").cast("long").alias("doc_id")).agg(F.max((F.col("toxic") != 0).cast("int")).alias("grade"))


def fit(docs: DataFrame, labels: DataFrame, per_class: int = 1500, max_words: int = 1024, min_gain: float = 16.0, l2: float = 1e-4) -> CumulativeLink:
    """Fit on a bounded, hash-chosen sample of labelled documents (see module docstring).

    `held`: the sample's doc_id, grade and P(grade > 0) by a model of the other half."""
    none = CumulativeLink(np.zeros(0, np.uint64), np.zeros(0), np.full(1, 40.0))
    grades = graded(labels)
    picked = sample_ids(grades.where("grade = 0"), per_class).unionByName(sample_ids(grades.where("grade > 0"), per_class))
    chosen = F.broadcast(picked.join(grades, "doc_id"))  # at most 2 * per_class rows of two numbers
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).join(chosen, "doc_id").select("doc_id", "grade", "text")
    bags = slim.mapInArrow(_bags(), _BAG).groupBy("doc_id").agg(F.min(F.struct("grade", "words", "counts")).alias("b")).select("doc_id", "b.*")
    bags = stash(bags, "toxicity-sample")
    sizes = {(r[0], r[1]): r[2] for r in bags.groupBy(F.expr("pmod(doc_id div 3, 2)").alias("half"), "grade").count().collect()}  # at most 4 rows
    if len({g for _, g in sizes}) < 2:
        return none
    table_ = stash(bags.mapInArrow(_frequencies, "word long, n00 long, n01 long, n10 long, n11 long").groupBy("word").agg(*[F.sum(c).alias(c) for c in ("n00", "n01", "n10", "n11")]), "toxicity-words")

    def select(halves: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
        """The features that the documents of some halves select, sorted, and whether each speaks for toxicity."""
        n1, n0 = (sum(sizes.get((h, g), 0) for h in halves) for g in (1, 0))
        if not n1 or not n0:
            return np.zeros(0, np.uint64), np.zeros(0, bool)
        d1, d0 = (" + ".join(f"n{h}{g}" for h in halves) for g in (1, 0))
        d = table_.select("word", F.expr(d1).alias("d1"), F.expr(d0).alias("d0")).where("d1 + d0 >= 4").withColumn("gain", F.expr(_gain_sql("d1", "d0", n1, n0)))
        rows = d.where(F.col("gain") >= min_gain).orderBy(F.desc("gain"), "word").limit(max_words).collect()  # max_words rows
        words = np.array([r["word"] for r in rows], np.int64).view(np.uint64)
        order = np.argsort(words)
        return words[order], np.array([r["d1"] / n1 > r["d0"] / n0 for r in rows], bool)[order]

    features = {h: select(h) for h in ((0, 1), (0,), (1,))}
    union = np.unique(np.concatenate([w for w, _ in features.values()]))
    if len(union) == 0:
        return none

    @lean
    def narrowed(batches):
        for batch in batches:
            out = []
            for words, n in zip(batch.column("words").to_pylist(), batch.column("counts").to_pylist(), strict=True):
                words, n = np.frombuffer(words, np.uint64), np.frombuffer(n, np.int32)
                at = np.minimum(np.searchsorted(union, words), len(union) - 1)
                hit = union[at] == words
                out.append((at[hit].astype(np.int32).tobytes(), n[hit].tobytes()))
            yield pa.RecordBatch.from_arrays([batch.column("doc_id"), batch.column("grade"), pa.array([a for a, _ in out], pa.binary()), pa.array([n for _, n in out], pa.binary())], names=["doc_id", "grade", "words", "counts"])

    rows = sorted(bags.select("doc_id", "grade", "words", "counts").mapInArrow(narrowed, _BAG).collect(), key=lambda r: r[0])  # selected features of 2 * per_class documents
    ids, grade = np.array([r[0] for r in rows]), np.array([r[1] for r in rows], int)
    owner = np.repeat(np.arange(len(rows)), [len(r[2]) // 4 for r in rows])
    at = np.frombuffer(b"".join(r[2] for r in rows), np.int32)
    value = np.log1p(np.frombuffer(b"".join(r[3] for r in rows), np.int32)).astype(np.float32)
    del rows

    def dense(part: np.ndarray, columns: np.ndarray, kind=np.float32) -> np.ndarray:
        """The counts of some rows and features as a matrix; the whole one, of all features, is never held."""
        row, column = np.cumsum(part) - 1, np.full(len(union), -1)
        column[columns] = np.arange(len(columns))
        hit = part[owner] & (column[at] >= 0)
        out = np.zeros((int(part.sum()), len(columns)), kind, order="F")
        out[row[owner[hit]], column[at[hit]]] = value[hit]
        return out

    half = _half(ids) % 2
    place = {h: np.searchsorted(union, w) for h, (w, _) in features.items()}
    level = np.where(grade > 0, 1, 0)
    for h in (0, 1):
        mine, proof = (half == h) & (grade > 0), dense(np.ones(len(ids), bool), place[(1 - h,)][features[(1 - h,)][1]]).sum(axis=1)
        if mine.any():
            level[mine & (proof > np.median(proof[mine]))] = 2
    n1, n0 = (grade > 0).sum(), (grade == 0).sum()
    base = grades.agg(F.avg("grade")).first()[0]

    def train(halves: tuple[int, ...]) -> CumulativeLink:
        part, (words, _) = np.isin(half, halves), features[halves]
        if len(words) == 0:
            return none
        weights, cuts = fit_cumulative_link(dense(part, place[halves], float), np.unique(level[part], return_inverse=True)[1], l2)
        # The sample is balanced by class; shift the cuts to the labelled base rate.
        bad = (grade[part] > 0).mean()
        if 0 < base < 1 and 0 < bad < 1:
            cuts = cuts + np.log(bad / (1 - bad)) - np.log(base / (1 - base))
        return CumulativeLink(words, weights, cuts)

    held = np.zeros(len(ids))
    for h in (0, 1):
        m = train((1 - h,))
        held[half == h] = m.exceed(dense(half == h, place[(1 - h,)]) @ m.weights)[:, 0] if len(m.words) else 0
    full = train((0, 1))
    full.held = (ids, grade, held)
    give_back()
    return full


#: Bins of P(grade > 0) among which the threshold is chosen.
BINS = 100


def scores(docs: DataFrame, model: CumulativeLink) -> DataFrame:
    """doc_id, z (w . x) of every row of docs."""

    @lean
    def run(batches):
        for batch in sliced(batches, SLICE):
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(model.score(batch.column(1)))], names=["doc_id", "z"])

    return docs.select("doc_id", F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, z double")


def _exceed_sql(model: CumulativeLink) -> list[Column]:
    """P(grade > k) from z."""
    return [1 / (1 + F.exp(-F.greatest(F.lit(-40.0), F.least(F.lit(40.0), F.col("z") - float(c))))) for c in model.cuts]


def calibrate(model: CumulativeLink, scored: DataFrame, labels: DataFrame) -> float:
    """The threshold of fewest errors over all labelled documents.

    scored: doc_id, z of all documents.  The sample's documents count by their held-out scores."""
    if len(model.words) == 0:
        return 0.5
    ids, grade, held = model.held
    spark = scored.sparkSession
    own = F.broadcast(spark.createDataFrame([(int(i),) for i in ids], "doc_id long"))  # at most 2 * per_class ids
    rest = scored.join(graded(labels), "doc_id").join(own, "doc_id", "left_anti")
    got = rest.groupBy("grade", F.floor(BINS * _exceed_sql(model)[0]).cast("int").alias("bin")).count().collect()  # at most 2 * (BINS + 1) rows
    counts = np.zeros((2, BINS + 1))
    np.add.at(counts, (grade, np.floor(BINS * held).astype(int)), 1)
    for g, k, n in got:
        counts[g, k] += n
    cuts = np.arange(5, BINS - 4)
    errors = np.array([counts[1, :k].sum() + counts[0, k:].sum() for k in cuts])
    best = cuts[errors == errors.min()]
    return float(best[len(best) // 2]) / BINS


def severity(docs: DataFrame, labels: DataFrame, per_class: int = 1500, threshold: float | None = None) -> DataFrame:
    """docs' rows as doc_id, p_toxic, severity (expected grade), grade (likeliest), toxic."""
    model = fit(docs, labels, per_class)
    scored = stash(scores(docs.withColumn("doc_id", F.col("doc_id").cast("long")), model), "toxicity-scores")
    limit = calibrate(model, scored, labels) if threshold is None else threshold
    up = _exceed_sql(model)
    share = [a - b for a, b in zip([F.lit(1.0), *up], [*up, F.lit(0.0)], strict=True)]
    likeliest = F.array_position(F.array(*share), F.greatest(*share)) - 1
    return scored.select("doc_id", up[0].alias("p_toxic"), sum(up[1:], up[0]).alias("severity"), likeliest.cast("int").alias("grade"), (up[0] >= limit).alias("toxic"))


def drop_toxic(docs: DataFrame, labels: DataFrame, per_class: int = 1500, threshold: float | None = None) -> DataFrame:
    """docs without the rows judged toxic; all columns stay."""
    model = fit(docs, labels, per_class)
    if len(model.words) == 0:
        return docs
    if threshold is None:
        threshold = calibrate(model, stash(scores(docs.withColumn("doc_id", F.col("doc_id").cast("long")), model), "toxicity-scores"), labels)
    at = docs.columns.index("text")

    @lean
    def run(batches):
        for batch in sliced(batches, SLICE):
            yield batch.filter(pa.array(model.exceed(model.score(batch.column(at)))[:, 0] < threshold))

    return docs.mapInArrow(run, docs.schema)
