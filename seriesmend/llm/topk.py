"""Exact top-k search by inner product on a bit-sliced index.

Index.  Vectors are quantised to integers and dealt into blocks.  In a block every attribute,
shifted by its minimum, is kept as bit slices: one bitmap per binary digit, a bit per row.

Search.  A query's score is a sum of shifted slices, added with bitmap arithmetic only: full
adders (carry-save) reduce all slices of one weight to one, once for positive and once for
negative query components; the difference is again a list of slices.  Rows are then selected
from the most significant slice downward until at most `slack * k` rows are in question; those
boundary rows are resolved exactly by their integer scores, ties to the smaller id.

Plan.  The query set is packed into groups that are sent to every block (an equi-join on the
block number); each block returns its k best per query and one aggregate merges them.  Nothing
is broadcast or collected but the number of rows.

Defined cases.  Vectors that are null or hold null or non-finite components take no part.
Shorter vectors count as padded with zeros.  A query's candidates are all rows with another id
(repeated rows of its own id are left out, other repeated rows are listed as often as they
occur).  Fewer than k candidates: all of them.  Extra columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def add_slices(levels: dict[int, list[int]]) -> list[int]:
    """Sum of bitmaps, levels[w] holding those of weight 2**w; returns one bitmap per digit."""
    out, w = [], 0
    while any(k >= w for k in levels):
        have = levels.pop(w, [])
        up = levels.setdefault(w + 1, []) if len(have) > 1 else None
        while len(have) > 2:
            a, b, c = have.pop(), have.pop(), have.pop()
            odd = a ^ b
            have.append(odd ^ c)
            up.append((a & b) | (c & odd))
        if len(have) == 2:
            a, b = have
            up.append(a & b)
            have = [a ^ b]
        out.append(have[0] if have else 0)
        w += 1
    return out


def subtract_slices(plus: list[int], minus: list[int], full: int) -> list[int]:
    """plus - minus as slices of a two's complement number; the last slice is the sign."""
    n = max(len(plus), len(minus)) + 1
    out, carry = [], full
    for i in range(n):
        a = plus[i] if i < len(plus) else 0
        b = full ^ (minus[i] if i < len(minus) else 0)
        odd = a ^ b
        out.append(odd ^ carry)
        carry = (a & b) | (carry & odd)
    return out


def select_top(slices: list[int], full: int, k: int, enough: int) -> int:
    """Rows that can be among the k largest, from the sign slice downward; stops early once
    at most `enough` rows are in question."""
    sure, tied = 0, full
    for i in range(len(slices) - 1, -1, -1):
        if (sure | tied).bit_count() <= enough:
            break
        upper = tied & (full ^ slices[i] if i == len(slices) - 1 else slices[i])
        if (sure | upper).bit_count() >= k:
            tied = upper
        else:
            sure, tied = sure | upper, tied & ~upper
    return sure | tied


class BitSlicedBlock:
    """The bit-sliced index of a block of integer vectors."""

    def __init__(self, ids: np.ndarray, rows: np.ndarray):
        self.ids, self.rows, self.n = ids, rows, len(ids)
        self.full = (1 << self.n) - 1
        self.low = rows.min(axis=0)
        self.slices = []
        for d in range(rows.shape[1]):
            shifted = (rows[:, d] - self.low[d]).astype(np.uint64)
            self.slices.append([int.from_bytes(np.packbits(((shifted >> np.uint64(b)) & np.uint64(1)).astype(np.uint8), bitorder="little").tobytes(), "little") for b in range(int(shifted.max()).bit_length())])

    def top(self, query: np.ndarray, k: int, slack: int = 4) -> np.ndarray:
        """Positions that hold the k best scores (a few more where slices tie)."""
        if self.n <= slack * k:
            return np.arange(self.n)
        signed: tuple[dict, dict] = ({}, {})
        for d, q in enumerate(query.tolist()):
            levels = signed[q < 0]
            for c in range(abs(q).bit_length()):
                if (abs(q) >> c) & 1:
                    for b, bitmap in enumerate(self.slices[d]):
                        levels.setdefault(b + c, []).append(bitmap)
        total = subtract_slices(add_slices(signed[0]), add_slices(signed[1]), self.full)
        found = select_top(total, self.full, k, slack * k)
        return np.flatnonzero(np.unpackbits(np.frombuffer(found.to_bytes(-(-self.n // 8), "little"), np.uint8), bitorder="little", count=self.n))


def _packed(table: pa.Table) -> tuple[pa.Array, pa.Array, pa.Array]:
    """Ids, one matrix of all vectors in the narrowest integers that hold it, and its type."""
    rows = [np.frombuffer(v, np.int64) for v in table.column("v").to_pylist()]
    out = np.zeros((len(rows), max(map(len, rows))), np.int64)
    for i, row in enumerate(rows):
        out[i, : len(row)] = row
    low, high = (int(out.min()), int(out.max())) if out.size else (0, 0)
    kind = next(k for k in ("<i1", "<i2", "<i4", "<i8") if np.iinfo(k).min <= low and high <= np.iinfo(k).max)
    return pa.array([table.column("vec_id").to_pylist()], pa.list_(pa.int64())), pa.array([out.astype(kind).tobytes()], pa.binary()), pa.array([kind], pa.string())


def _matrix(ids: list, data: bytes, kind: str) -> np.ndarray:
    return np.frombuffer(data, kind).astype(np.int64).reshape(len(ids), -1)


def quantised(vectors: DataFrame, scale: float = 64.0) -> DataFrame:
    """vec_id, v (integers as 8-byte little-endian binary) of the rows that take part."""
    good = "vec_id IS NOT NULL AND embedding IS NOT NULL AND forall(embedding, x -> x IS NOT NULL AND NOT isnan(x) AND abs(CAST(x AS DOUBLE)) < double('infinity'))"
    rows = vectors.where(good).select(F.col("vec_id").cast("long").alias("vec_id"), F.expr(f"transform(embedding, x -> floor({scale}D * CAST(x AS DOUBLE)))").alias("v"))

    def pack(batches):
        for batch in batches:
            lists = batch.column(1)
            off, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array([flat[a:b].tobytes() for a, b in zip(off[:-1], off[1:], strict=True)], pa.binary())], names=["vec_id", "v"])

    return rows.mapInArrow(pack, "vec_id long, v binary")


def top_k(vectors: DataFrame, is_query: Column, k: int = 20, scale: float = 64.0, block_rows: int = 8192, query_group: int = 512) -> DataFrame:
    """query_id, rank, vec_id, score: each query's k best candidates among all rows."""
    index = quantised(vectors, scale)
    n = vectors.count()
    blocks, groups = -(-max(n, 1) // block_rows), max(1, -(-index.where(is_query).count() // query_group))
    dealt = index.withColumn("block", F.pmod(F.xxhash64("vec_id", "v", F.lit(1)), F.lit(blocks)).cast("int"))
    # An id that several vectors hold asks once for each; `key` tells its questions apart.
    queries = index.where(is_query).dropDuplicates(["vec_id", "v"]).withColumn("key", F.xxhash64("vec_id", "v")).withColumn("part", F.pmod(F.xxhash64("vec_id", F.lit(2)), F.lit(groups)).cast("int"))

    def gathered(by: str, p: str):
        def run(table: pa.Table) -> pa.Table:
            keys = table.column("key").to_pylist() if "key" in table.column_names else []
            return pa.Table.from_arrays([table.column(by).slice(0, 1), *_packed(table), pa.array([keys], pa.list_(pa.int64()))], names=[by, f"{p}_ids", f"{p}_data", f"{p}_kind", f"{p}_keys"])

        return run, f"{by} int, {p}_ids array<long>, {p}_data binary, {p}_kind string, {p}_keys array<long>"

    packed = queries.groupBy("part").applyInArrow(*gathered("part", "q"))
    built = dealt.groupBy("block").applyInArrow(*gathered("block", "b")).drop("b_keys")
    sent = packed.withColumn("block", F.explode(F.expr(f"sequence(0, {blocks - 1})")))
    paired = sent.join(built, "block").select("q_ids", "q_data", "q_kind", "b_ids", "b_data", "b_kind", "q_keys", "block", "part").repartition(F.col("block"), F.col("part"))

    def search(batches):
        for batch in batches:
            for row in range(batch.num_rows):
                q_ids, q_data, q_kind, b_ids, b_data, b_kind, q_keys = (batch.column(c)[row].as_py() for c in range(7))
                queries, rows = _matrix(q_ids, q_data, q_kind), _matrix(b_ids, b_data, b_kind)
                dims = min(queries.shape[1], rows.shape[1])  # what one side lacks counts as zero
                queries, block = queries[:, :dims], BitSlicedBlock(np.array(b_ids), np.ascontiguousarray(rows[:, :dims]))
                out = []
                for qid, key, q in zip(q_ids, q_keys, queries, strict=True):
                    own = int((block.ids == qid).sum())
                    at = block.top(q, k + own)
                    at = at[block.ids[at] != qid]
                    score = block.rows[at] @ q
                    best = np.lexsort((block.ids[at], -score))[:k]
                    out += [(qid, key, int(block.ids[at[i]]), int(score[i])) for i in best]
                yield pa.RecordBatch.from_arrays([pa.array([o[j] for o in out], pa.int64()) for j in range(4)], names=["query_id", "key", "vec_id", "score"])

    hits = paired.mapInArrow(search, "query_id long, key long, vec_id long, score long")
    best = hits.groupBy("query_id", "key").agg(F.sort_array(F.collect_list(F.struct((-F.col("score")).alias("s"), "vec_id"))).alias("all"))  # k rows per block
    return best.select("query_id", F.posexplode(F.slice("all", 1, k)).alias("rank", "hit")).select("query_id", (F.col("rank") + 1).cast("int").alias("rank"), F.col("hit.vec_id").alias("vec_id"), (-F.col("hit.s")).alias("score"))


ORACLE_SQL = """
WITH v AS (SELECT vec_id, list_transform(embedding, lambda x: floor(64 * x::DOUBLE)::BIGINT) AS v FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
e AS (SELECT vec_id, unnest(v) AS x, generate_subscripts(v, 1) AS d FROM v),
s AS (SELECT q.vec_id AS query_id, c.vec_id, sum(q.x * c.x)::BIGINT AS score FROM e q JOIN e c ON q.d = c.d AND q.vec_id <> c.vec_id WHERE q.vec_id % 20 = 0 GROUP BY 1, 2)
SELECT query_id, rank, vec_id, score FROM (SELECT query_id, (row_number() OVER (PARTITION BY query_id ORDER BY score DESC, vec_id))::INTEGER AS rank, vec_id, score FROM s) WHERE rank <= 20
"""
