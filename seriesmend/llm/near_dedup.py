"""MinHash near-duplicate detection: universal hash minima, banding, signature verification,
exact confirmation on full sets, and components by alternating large-star and small-star.

Sets.  A document's set holds its distinct w-word shingles (words lower-cased in A-Z only);
with fewer than w words but at least one, the whole sequence is its single element; null and
wordless texts have an empty set and are linked with nothing.

Whole results.  Documents with equal sets collapse into one representative first, so a group
of copies costs one row.  Representatives that share a band bucket are candidates.  Buckets
never emit all pairs.  Every bucket has a hub, the member met most often in crowded buckets,
and its members are tested against the hub (twice: the members left apart get a hub of their
own).  What is then still outside the hub's component follows from set algebra.  With D(x) the
elements in which x differs from the hub, two sets that share no element of D differ in
|D(x)| + |D(y)| elements, and if x misses the hub that is too many for any y: a link of x
needs at least (f(x) + f(y)) / 2 shared elements of D, f(x) = |D(x)| - k |x|,
k = (1 - t) / (1 + t).  So those members are joined by hub and element on the first elements
of D only (as many as the needed overlap leaves, elements outside the hub first, those known
to be frequent last), where what stands behind the element still suffices; that meets every
linked pair and hardly any other.  No cap applies.
Pairs are tested from cheap to full: set sizes, signatures, then the full sets.  Misses come
only from banding (32 bands of 4 rows: below 1e-7 for a link at 0.8) and from the signature
test (six standard errors: below 1e-8).  Keys that a large share of the rows may hold (a set,
a bucket, a hub) meet in aggregates with partial sums or in plain equi-joins whose large
partitions Spark splits.

Defined cases.  Repeated rows are copies of each other.  A null doc_id stands alone
(component null, kept).  Extra columns of the input are ignored.  Ties go to the smaller id.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import discard, hash_strings, lean, mix64, sliced, split_words, stash

BANDS, ROWS = 32, 4
_SLICE = 4096


def hash_family(n: int, seed: int = 7) -> tuple[np.ndarray, np.ndarray]:
    """n universal hash functions x -> (a * x + b) >> 32 on 64 bits, a odd."""
    rng = np.random.default_rng(seed)
    return rng.integers(0, 2**63, n, dtype=np.uint64) * np.uint64(2) + np.uint64(1), rng.integers(0, 2**63, n, dtype=np.uint64)


def shingle_sets(texts, w: int) -> list[np.ndarray]:
    """The sorted distinct shingle hashes of every text."""
    off, codes, vocab = split_words(texts, lower=True)
    words = hash_strings(vocab)[codes]
    out = []
    with np.errstate(over="ignore"):
        rolled = words.copy()
        for k in range(1, w):
            nxt = np.concatenate([words[k:], np.zeros(min(k, len(words)), np.uint64)])
            rolled = mix64(rolled * np.uint64(0x100000001B3) + nxt)
        for a, b in zip(off[:-1], off[1:], strict=True):
            n = b - a
            if n >= w:
                out.append(np.unique(rolled[a : b - w + 1]))
            elif n:
                short = np.uint64(n)
                for x in words[a:b]:
                    short = mix64(np.asarray([short * np.uint64(0x9E3779B1) + x]))[0]
                out.append(np.asarray([short], np.uint64))
            else:
                out.append(np.zeros(0, np.uint64))
    return out


def minima(items: np.ndarray, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """The least value of each hash function over the items (long sets in slices)."""
    best = np.full(len(a), 2**32 - 1, np.uint32)
    with np.errstate(over="ignore"):
        for k in range(0, len(items), _SLICE):
            part = items[k : k + _SLICE]
            best = np.minimum(best, ((part[None, :] * a[:, None] + b[:, None]) >> np.uint64(32)).astype(np.uint32).min(axis=1))
    return best


def _signer(w: int, bands: int, rows: int):
    a, b = hash_family(bands * rows)
    salt = mix64(np.arange(1, bands + 1, dtype=np.uint64))

    @lean
    def run(batches):
        for batch in sliced(batches, 1000):
            sets = shingle_sets(batch.column(1), w)
            keys, band_keys, seen = [], [], {}
            for s in sets:
                key = hashlib.blake2b(s.tobytes(), digest_size=16).digest() if len(s) else None
                keys.append(key)
                if key is not None and key not in seen:
                    sig = minima(s, a, b).reshape(bands, rows).astype(np.uint64)
                    with np.errstate(over="ignore"):
                        h = salt.copy()
                        for r in range(rows):
                            h = mix64(h * np.uint64(0x100000001B3) + sig[:, r])
                    seen[key] = h.astype(np.int64)
                    band_keys.append(seen[key])
                else:
                    band_keys.append(None)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), pa.array([len(s) for s in sets], pa.int64()), pa.array(keys, pa.binary()), pa.array(band_keys, pa.list_(pa.int64()))],
                names=["doc_id", "n_shingles", "set_key", "bands"],
            )

    return run


def _setter(w: int, bands: int, rows: int):
    a, b = hash_family(bands * rows)

    @lean
    def run(batches):
        for part in sliced(batches, 512):
            sets = shingle_sets(part.column(1), w)
            yield pa.RecordBatch.from_arrays([part.column(0), pa.array([minima(s, a, b).tobytes() for s in sets], pa.binary()), pa.array([s.tobytes() for s in sets], pa.binary())], names=["rep", "sig", "items"])

    return run


def _confirmer(percent: int):
    """Signature check (six standard errors below the threshold), then the full sets."""

    @lean
    def run(batches):
        for batch in batches:
            good = np.zeros(batch.num_rows, bool)
            for i, (s, t, x, y) in enumerate(zip(*(batch.column(n) for n in ("sig_a", "sig_b", "items_a", "items_b")), strict=True)):
                s, t = np.frombuffer(s.as_py(), np.uint32), np.frombuffer(t.as_py(), np.uint32)
                p = percent / 100
                if (s == t).mean() < p - 6 * np.sqrt(p * (1 - p) / len(s)):
                    continue
                x, y = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(y.as_py(), np.uint64)
                both = len(np.intersect1d(x, y, assume_unique=True))
                good[i] = 100 * both >= percent * (len(x) + len(y) - both)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(pa.array(good)), batch.column(1).filter(pa.array(good))], names=["a", "b"])

    return run


def _differ(percent: int, frequent: np.ndarray):
    """The first elements of D of every row (rep, hub), as many as a link can leave unshared.

    is_open: the row is outside the hub's component, so partners are all rows of the hub;
    partners of other rows are outside, which asks for more shared elements."""
    up, down = 100 + percent, 100 - percent

    @lean
    def run(batches):
        for batch in batches:
            out, size, mine = [], [], []
            for apart, x, p in zip(*(batch.column(n) for n in ("is_open", "items_a", "items_b")), strict=True):
                x, p = np.frombuffer(x.as_py(), np.uint64), np.frombuffer(p.as_py(), np.uint64)
                new, gone = np.setdiff1d(x, p, assume_unique=True), np.setdiff1d(p, x, assume_unique=True)
                late = np.isin(new, frequent, assume_unique=True)
                d = np.concatenate([new[~late], new[late], gone])
                own = up * len(d) - down * len(x)  # f, times 100 + percent
                far = -(-(up * len(d) * percent - down * len(x) * (percent + 100)) // (up * percent))  # the partner's D is as large, but for its size
                shared = own - down * len(p) if apart.as_py() else own + down * len(p)
                need = max(1, far, shared // (2 * up) + 1)
                out.append(d[: max(0, len(d) - need + 1)].view(np.int64))
                size.append(len(d))
                mine.append(own)
            yield pa.RecordBatch.from_arrays([batch.column("rep"), batch.column("hub"), batch.column("n"), batch.column("is_open"), pa.array(size, pa.int64()), pa.array(mine, pa.int64()), pa.array(out, pa.list_(pa.int64()))], names=["rep", "hub", "n", "is_open", "size", "own", "d"])

    return run, "rep long, hub long, n long, is_open boolean, size long, own long, d array<long>"


@lean
def _tally(batches):
    """Element counts of a batch of sets."""
    for batch in batches:
        items, n = np.unique(np.frombuffer(b"".join(batch.column(0).to_pylist()), np.uint64), return_counts=True)
        many = n > 1
        yield pa.RecordBatch.from_arrays([pa.array(items[many].view(np.int64)), pa.array(n[many], pa.int64())], names=["item", "c"])


def frequent_elements(sets: DataFrame, most: int = 1 << 15) -> np.ndarray:
    """Elements common in a sixteenth of the sets.  They only set the order in which elements
    of D are tried; the result is the same whatever they are."""
    some = sets.where(F.pmod(F.xxhash64("rep"), F.lit(16)) == 0).select("items").mapInArrow(_tally, "item long, c long")
    top = some.groupBy("item").agg(F.sum("c").alias("c")).where("c >= 8").orderBy(F.desc("c"), "item").limit(most).select("item").toArrow()  # 256 kB at most
    return top.column("item").to_numpy().view(np.uint64)


def connected_components(edges: DataFrame) -> DataFrame:
    """(id, component) for every id in edges (a, b); the component is its smallest id.

    Alternates large-star and small-star; each round is one job whose edges are written to
    the shared folder.  Minima are combined before shuffles and hubs are met by joins, so a
    hub is never gathered in one place."""
    edges = stash(edges.select(F.greatest("a", "b").alias("a"), F.least("a", "b").alias("b")).where("a <> b").distinct(), "edges")
    before = None
    while True:
        both = edges.unionByName(edges.select(F.col("b").alias("a"), F.col("a").alias("b")))
        low = both.groupBy("a").agg(F.least(F.min("b"), F.first("a")).alias("m"))
        large = both.join(low, "a").where("b > a").select(F.col("b").alias("a"), F.col("m").alias("b")).where("a <> b").distinct()
        low = large.groupBy("a").agg(F.min("b").alias("m"))
        small = large.join(low, "a").select(F.explode(F.array(F.struct(F.col("b").alias("a"), F.col("m").alias("b")), F.struct("a", F.col("m").alias("b")))).alias("e")).select("e.*")
        old, edges = edges, stash(small.where("a <> b").distinct(), "edges")
        discard(old)
        now = edges.agg(F.count("*").alias("n"), F.sum(F.xxhash64("a", "b").cast("decimal(38,0)")).alias("h")).first()
        if now == before:
            return edges.select(F.col("a").alias("id"), F.col("b").alias("component")).unionByName(edges.select(F.col("b").alias("id"), F.col("b").alias("component")).distinct())
        before = now


def near_duplicates(docs: DataFrame, w: int = 5, percent: int = 80, bands: int = BANDS, rows: int = ROWS) -> DataFrame:
    """One row per row of docs: doc_id, n_shingles, component_id, kept."""
    spark = docs.sparkSession
    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    signed = stash(slim.mapInArrow(_signer(w, bands, rows), "doc_id long, n_shingles long, set_key binary, bands array<long>"), "signed")
    reps = stash(
        signed.where("set_key IS NOT NULL AND doc_id IS NOT NULL").groupBy("set_key").agg(F.min("doc_id").alias("rep"), F.first("n_shingles").alias("n"), F.first("bands", ignorenulls=True).alias("bands")),
        "reps",
    )
    # Buckets of two or more; the bucket id is the band key, which holds the band's number.
    entries = reps.select("rep", "n", F.explode("bands").alias("bucket"))
    crowded = entries.groupBy("bucket").agg(F.count("*").alias("c")).where("c > 1")
    members = stash(entries.join(crowded, "bucket"), "members")
    score = members.groupBy("rep").agg(F.sum("c").alias("score"))
    ranked = members.join(score, "rep")

    def with_hub(rows_: DataFrame) -> DataFrame:
        best = rows_.groupBy("bucket").agg(F.max(F.struct("score", (-F.col("rep")).alias("low"), "n")).alias("h"))
        return rows_.join(best.select("bucket", (-F.col("h.low")).alias("hub"), F.col("h.n").alias("hub_n")), "bucket")

    placed = stash(with_hub(ranked), "placed")
    discard(members)
    wanted = placed.select("rep").distinct()
    sets = slim.where("doc_id IS NOT NULL").join(wanted.withColumnRenamed("rep", "doc_id"), "doc_id").mapInArrow(_setter(w, bands, rows), "rep long, sig binary, items binary")
    # A repeated doc_id may carry several texts; the representative's own set is the one whose size is on record.
    sets = stash(sets.join(reps.select("rep", "n"), "rep").where(F.octet_length("items") == 8 * F.col("n")).drop("n").dropDuplicates(["rep"]), "sets")

    def side(s: str, key: str | None = None, sig: bool = True) -> DataFrame:
        return sets.select(F.col("rep").alias(key or s), *([F.col("sig").alias(f"sig_{s}")] if sig else []), F.col("items").alias(f"items_{s}"))

    def confirmed(pairs: DataFrame) -> DataFrame:
        return pairs.join(side("a"), "a").join(side("b"), "b").select("a", "b", "sig_a", "sig_b", "items_a", "items_b").mapInArrow(_confirmer(percent), "a long, b long")

    def component(name: str, key: str) -> DataFrame:
        return comp.select(F.col("id").alias(key), F.col("component").alias(name))

    def apart(rows_: DataFrame) -> DataFrame:
        """rows_ (rep, hub, ...) with the components of rep and hub, and whether they differ."""
        both = rows_.join(component("component", "rep"), "rep", "left").join(component("hub_component", "hub"), "hub", "left")
        both = both.withColumns({"component": F.coalesce("component", "rep"), "hub_component": F.coalesce("hub_component", "hub")})
        return both.withColumn("is_open", F.col("component") != F.col("hub_component"))

    def merged(links: DataFrame) -> DataFrame:
        """Components after new links between known ones."""
        joined = links.join(component("c_a", "a"), "a", "left").join(component("c_b", "b"), "b", "left").select(F.coalesce("c_a", "a").alias("a"), F.coalesce("c_b", "b").alias("b"))
        new = connected_components(joined)
        known = comp.select("id", "component").unionByName(new.select("id", F.col("id").alias("component"))).groupBy("id").agg(F.min("component").alias("component"))
        return stash(known.join(new.select(F.col("id").alias("component"), F.col("component").alias("better")), "component", "left").select("id", F.coalesce("better", "component").alias("component")), "components")

    close = F.expr(f"100 * least(n, hub_n) >= {percent} * greatest(n, hub_n)")
    to_hub = lambda rows_: rows_.where("rep <> hub").where(close).select(F.col("rep").alias("a"), F.col("hub").alias("b")).distinct()
    comp = stash(connected_components(confirmed(to_hub(placed))), "components")
    # The members apart get a hub of their own; a bucket of two has none left to meet.
    left = apart(placed).where("is_open AND c > 2").select("bucket", "rep", "n", "c", "score", "component")
    second = with_hub(left).join(component("hub_component", "hub"), "hub", "left").where("component <> coalesce(hub_component, hub)")
    comp = merged(confirmed(to_hub(second)))
    # The rest by set algebra, over all buckets of a hub at once.
    state = apart(placed.where("c > 2"))
    busy = state.where("is_open").select("bucket").distinct()
    groups = state.join(busy, "bucket", "left_semi").where("rep <> hub").select("rep", "hub", "n", "is_open").distinct()
    run, kind = _differ(percent, frequent_elements(sets))
    differing = groups.join(side("a", "rep", sig=False), "rep").join(side("b", "hub", sig=False), "hub").select("rep", "hub", "n", "is_open", "items_a", "items_b").mapInArrow(run, kind)
    parts = stash(differing.select("rep", "hub", "n", "is_open", "size", "own", F.posexplode("d").alias("pos", "item")).join(component("component", "rep"), "rep", "left").withColumn("component", F.coalesce("component", "rep")), "differences")
    x, y = parts.where("is_open").alias("x"), parts.alias("y")
    # The first shared element leaves as many as stand behind it; the pair needs (f(x) + f(y)) / 2.
    enough = f"x.own + y.own <= {2 * (100 + percent)} * least(x.size - x.pos, y.size - y.pos)"
    fresh = f"{enough} AND x.component <> y.component AND (NOT y.is_open OR x.rep < y.rep) AND 100 * least(x.n, y.n) >= {percent} * greatest(x.n, y.n)"
    pairs = x.join(y, (F.col("x.hub") == F.col("y.hub")) & (F.col("x.item") == F.col("y.item")) & F.expr(fresh)).select(F.least("x.rep", "y.rep").alias("a"), F.greatest("x.rep", "y.rep").alias("b"))
    comp = merged(confirmed(pairs.distinct()))
    discard(parts)
    labelled = reps.join(comp.withColumnRenamed("id", "rep"), "rep", "left").select("set_key", F.coalesce("component", "rep").alias("component_id"))
    out = signed.select("doc_id", "n_shingles", "set_key").join(labelled, "set_key", "left")
    component = F.when(F.col("doc_id").isNotNull(), F.coalesce("component_id", "doc_id"))
    return out.select("doc_id", "n_shingles", component.alias("component_id")).withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def drop_near_duplicates(docs: DataFrame, w: int = 5, percent: int = 80) -> DataFrame:
    """docs without all but one document of each group; of repeated rows one stays."""
    from pyspark.sql import Window

    kept = near_duplicates(docs, w, percent).where("kept AND doc_id IS NOT NULL").select(F.col("doc_id").alias("__kept_id")).distinct()
    known = docs.where("doc_id IS NOT NULL").join(kept, F.col("doc_id").cast("long") == F.col("__kept_id")).drop("__kept_id")
    once = Window.partitionBy("doc_id", F.xxhash64("text")).orderBy("doc_id")
    known = known.withColumn("__copy", F.row_number().over(once)).where("__copy = 1").drop("__copy")
    return known.unionByName(docs.where("doc_id IS NULL"))
