"""Variable-capacity best-fit packing of documents into training sequences.

Lengths are whole numbers up to the largest permitted capacity, so the packing problem is the
histogram of piece lengths.  Best fit in decreasing length runs on that histogram (its size
is bounded by the capacity, not by the data): equal bins are kept as groups, one step places
all pieces of one length.  When no open bin fits, the capacity with the least cost per placed
token is opened; at the end each bin is downsized to the smallest permitted capacity that
holds its contents.  The plan (length, rank interval) -> (group of bins, slot) is then joined
to the pieces, which are ranked inside their length class.  Ranks are counted per (length,
shard) first, so that a length shared by a third of all pieces is still dealt out.

Texts longer than the largest capacity are cut into pieces of that capacity and a rest.
Nothing is dropped.  `pack` places pieces of given lengths; `sequences` encodes the texts with
a public tokenizer file, packs the id streams and returns the filled sequences.

The plan's size is bounded by the capacities (a few runs per length and open group), not by the
data; it is broadcast up to MOST_RUNS runs and joined by length beyond.

Defined cases: a length of 0 forms no piece (one row with piece 0, length 0 and null bin, so
rows stay accounted for); null or empty texts encode to the end id alone; repeated rows are
packed as often as they occur; ties by doc_id, piece and payload; extra columns are ignored.
"""

from __future__ import annotations

from collections import defaultdict

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_RE, lean, n_partitions, sliced, stash

CAPACITIES = (256, 512, 1024, 2048)
#: Fixed cost of a sequence (padding to alignment, launch), in tokens.
OVERHEAD = 16
#: Runs of a plan that are broadcast (48 bytes each); longer plans are joined by a shuffle.
MOST_RUNS = 500_000


def plan_bins(histogram: dict[int, int], capacities=CAPACITIES, overhead: float = OVERHEAD) -> tuple[list[tuple], list[tuple]]:
    """Best fit decreasing over {length: count}.

    Returns (runs, bins).  run: (length, first rank, count, first bin, per_bin, slot, capacity):
    ranks from `first` on fill consecutive bins, per_bin pieces in each, the first at offset
    `slot`.  bins: (first bin, number of bins, capacity, used) of equal bins."""
    sizes = sorted(capacities)
    open_groups: dict[int, dict[int, list]] = defaultdict(dict)  # room left -> {group: [bins, capacity, used]}
    made, parent = 0, {}
    placements: list[tuple] = []

    def put(room, group, bins, capacity, used):
        open_groups[room][group] = [bins, capacity, used]

    def fill(length, first, count, group, bins, capacity, used):
        """Put count pieces into the bins of a group, as many in a bin as fit; the group splits."""
        nonlocal made
        per = (capacity - used) // length
        full, part = divmod(count, per)
        for many, each in ((full, per), (1 if part else 0, part)):
            if many:
                made += 1
                parent[made] = (group, many)
                placements.append((length, first, many * each, made, each, used))
                first += many * each
                put(capacity - used - each * length, made, many, capacity, used + each * length)
        rest = bins - full - (1 if part else 0)
        if rest:
            made += 1
            parent[made] = (group, rest)
            put(capacity - used, made, rest, capacity, used)

    for length in sorted((k for k, n in histogram.items() if k > 0 and n > 0), reverse=True):
        left, first = histogram[length], 0
        for room in sorted(r for r in open_groups if r >= length):
            for group in sorted(open_groups[room]):
                if not left:
                    break
                bins, capacity, used = open_groups[room].pop(group)
                take = min(left, bins * (room // length))
                fill(length, first, take, group, bins, capacity, used)
                first, left = first + take, left - take
            if not open_groups[room]:
                del open_groups[room]
        while left:
            # A bin of c holds min(left, c // length) pieces now; its room serves shorter ones later.
            fit = [c for c in sizes if c >= length]
            cap = min(fit, key=lambda c: ((c + overhead) / (min(left, c // length) * length) * (1 if left >= c // length else 1 + (c - left * length) / c), c))
            per = cap // length
            take = left if left < per else left - left % per
            bins = -(-take // per)
            made += 1
            parent[made] = (None, bins)
            fill(length, first, take, made, bins, cap, 0)
            first, left = first + take, left - take
    # Groups that never split hold the final bins; every older group is a run of such leaves.
    spans: dict[int, list[tuple[int, int, int]]] = {}
    bins, total = [], 0
    for g, n, used in sorted((g, n, used) for groups in open_groups.values() for g, (n, _, used) in groups.items()):
        cap = min(c for c in sizes if c >= used)
        bins.append((total, n, cap, used))
        spans[g] = [(total, n, cap)]
        total += n
    children = defaultdict(list)
    for g, (above, _) in parent.items():
        children[above].append(g)
    for g in sorted(parent, reverse=True):  # children are younger than their parents
        if g not in spans:
            spans[g] = [s for c in children[g] for s in spans[c]]
    out = []
    for length, first, _, g, per, slot in placements:
        for bin_from, n, cap in spans[g]:
            out.append((length, first, n * per, bin_from, per, slot, cap))
            first += n * per
    return out, bins


def pack(docs: DataFrame, length, capacities=CAPACITIES, overhead: float = OVERHEAD, payload: str | None = None, width: int = 1) -> DataFrame:
    """doc_id, piece, piece_start, length, bin_id, bin_offset, capacity of every piece.

    length: Column with the number of tokens of a row of docs.  payload: a binary column of
    `width` bytes a token, whose slices the pieces carry along (column payload)."""
    spark = docs.sparkSession
    top, shards = max(capacities), n_partitions(spark)
    sized = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.coalesce(length.cast("long"), F.lit(0)).alias("n"), F.col(payload).alias("payload") if payload else F.lit(None).cast("binary").alias("payload"))
    cuts = F.expr(f"transform(sequence(0L, greatest(0L, CAST(ceil(n / {top}) AS BIGINT) - 1L)), i -> struct(i AS piece, least({top}L, n - i * {top}L) AS length))")
    pieces = sized.select("doc_id", "payload", F.explode(cuts).alias("p")).select("doc_id", "p.piece", (F.col("p.piece") * top).alias("piece_start"), F.col("p.length").alias("length"), F.expr(f"substring(payload, CAST(p.piece * {top * width} + 1 AS INT), CAST(p.length * {width} AS INT))").alias("payload"))
    pieces = stash(pieces.withColumn("shard", F.pmod(F.xxhash64("doc_id", "piece"), F.lit(shards)).cast("int")), "pieces", codec="zstd")
    tally = stash(pieces.where("length > 0").groupBy("length", "shard").agg(F.count("*").alias("n")), "tally")
    histogram = {r[0]: r[1] for r in tally.groupBy("length").agg(F.sum("n")).collect()}  # at most `top` rows
    placements, bins = plan_bins(histogram, capacities, overhead)
    base = tally.withColumn("base", F.sum("n").over(Window.partitionBy("length").orderBy("shard")) - F.col("n")).drop("n")
    local = F.row_number().over(Window.partitionBy("length", "shard").orderBy("doc_id", "piece", "payload")) - 1
    ranked = pieces.where("length > 0").withColumn("local", local).join(base, ["length", "shard"]).withColumn("rank", F.col("base") + F.col("local"))
    runs: dict[int, list] = defaultdict(list)
    for k, *run in sorted(placements):
        runs[k].append(tuple(run))
    plan = spark.createDataFrame(list(runs.items()), "length long, runs array<struct<first:long, n:long, bin_from:long, per:long, slot:long, capacity:long>>")
    placed = ranked.join(F.broadcast(plan) if len(placements) <= MOST_RUNS else plan.hint("merge"), "length").withColumn("run", F.expr("get(filter(runs, r -> rank >= r.first AND rank < r.first + r.n), 0)"))
    nth = F.col("rank") - F.col("run.first")
    carried = ["payload"] if payload else []
    out = placed.select(
        "doc_id", "piece", "piece_start", "length",
        (F.col("run.bin_from") + F.floor(nth / F.col("run.per"))).alias("bin_id"),
        (F.col("run.slot") + F.pmod(nth, F.col("run.per")) * F.col("length")).alias("bin_offset"),
        F.col("run.capacity").alias("capacity"), *carried,
    )
    empty = pieces.where("length = 0").select("doc_id", "piece", "piece_start", "length", F.lit(None).cast("long").alias("bin_id"), F.lit(None).cast("long").alias("bin_offset"), F.lit(None).cast("long").alias("capacity"), *carried)
    return out.unionByName(empty)


def tokenized(docs: DataFrame, path: str) -> tuple[DataFrame, int]:
    """doc_id, n, ids of every row of docs, and the bytes an id takes in the binary ids.

    path: a public tokenizer file; every document ends with the end id."""
    from .token_store import encode_texts, id_width

    width = id_width(path)
    kind = np.dtype(f"<u{width}")

    @lean
    def run(batches):
        for batch in sliced(batches, 4000):
            for first, off, ids in encode_texts(batch.column(1), path):
                flat, off = ids.astype(kind), off.tolist()
                part = batch.column(0).slice(first, len(off) - 1)
                yield pa.RecordBatch.from_arrays([part, pa.array(np.diff(off), pa.int64()), pa.array([flat[a:b].tobytes() for a, b in zip(off[:-1], off[1:], strict=True)], pa.binary())], names=["doc_id", "n", "ids"])

    slim = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    return slim.mapInArrow(run, "doc_id long, n long, ids binary"), width


def sequences(docs: DataFrame, path: str, capacities=CAPACITIES, overhead: float = OVERHEAD) -> DataFrame:
    """bin_id, capacity, n_tokens, doc_ids, pieces, lengths, ids: one row per packed sequence.

    The lists doc_ids, pieces and lengths name the parts in their order in ids; a sequence
    holds at most max(capacities) ids, so the lists that meet in one row are bounded."""
    rows, width = tokenized(docs, path)
    placed = pack(rows, F.col("n"), capacities, overhead, payload="ids", width=width)
    parts = F.sort_array(F.collect_list(F.struct("bin_offset", "doc_id", "piece", "length", "payload"))).alias("parts")
    grouped = placed.groupBy("bin_id").agg(F.first("capacity").alias("capacity"), F.sum("length").alias("n_tokens"), parts)
    binary = grouped.select("bin_id", "capacity", "n_tokens", "parts.doc_id", "parts.piece", "parts.length", F.aggregate("parts.payload", F.lit(b""), lambda a, b: F.concat(a, b)).alias("ids"))
    kind = np.dtype(f"<u{width}")

    @lean
    def run(batches):
        for batch in batches:
            ids = pa.array([np.frombuffer(b, kind).astype(np.int32) for b in batch.column(6).to_pylist()], pa.list_(pa.int32()))
            yield pa.RecordBatch.from_arrays([*batch.columns[:6], ids], names=["bin_id", "capacity", "n_tokens", "doc_ids", "pieces", "lengths", "ids"])

    return binary.mapInArrow(run, "bin_id long, capacity long, n_tokens long, doc_ids array<long>, pieces array<long>, lengths array<long>, ids array<int>")


def word_count(text="text"):
    """Words of a text, a length to pack by without a tokenizer."""
    return F.expr(f"coalesce(regexp_count({text}, r'{WORD_RE}'), 0)")
