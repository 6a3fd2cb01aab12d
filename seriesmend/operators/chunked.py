"""The pruned maximum-weight path of a series too long for one task, in chunks of time.

With predecessors limited to the last L rows, the recurrence is linear in the (max, +) algebra:
a chunk maps the weights of the L rows before it to those of its own last L rows.  Four steps,
none of which sees a whole series:

1. range partitioning on (series, time) makes chunks; each gets copies of the L rows on either
   side of it;
2. every chunk computes its transfer matrix (L + 1 starts: each row before it, or none);
3. the matrices of a series, L x (L + 1) numbers a chunk, are applied in order, which gives the
   weights that enter every chunk; every chunk then replays the recurrence with them and reports
   where a path that leaves at each of its last L rows came in;
4. those pointer maps are followed from the best end backwards, which gives every chunk the row
   where the kept path leaves it; the chunk marks its part and repairs it between its own kept
   rows and the nearest ones beside it.

Defined cases: empty input gives an empty result; chunks shorter than L are allowed only at the
ends of a series, otherwise an error names the size to choose; rows with missing values are no
nodes; equal times keep the order of the files they are written to."""

from __future__ import annotations

from math import exp

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..kernels import paths
from ..model import CLEANED, TIE, Params, SpeedBounds
from ..sources.scratch import stash
from .batch import as_lists, global_moments, limited, matrix, own_bounds

_IDS = "series_id string, chunk int"


def chunks_of(df: DataFrame, n_chunks: int, lookback: int) -> DataFrame:
    """Rows with chunk and side: 0 the chunk's own, -1 and 1 copies of its neighbours' rows."""
    dealt = df.repartitionByRange(n_chunks, "series_id", "t").sortWithinPartitions("series_id", "t")
    rows = stash(dealt.withColumn("part", F.spark_partition_id()).withColumn("nth", F.monotonically_increasing_id()), "chunks")
    # Parts of a series are numbered without gaps: a row per series and part.
    sizes = rows.groupBy("series_id", "part").agg(F.count("*").alias("size"))
    w = Window.partitionBy("series_id").orderBy("part")
    sizes = sizes.withColumn("chunk", F.row_number().over(w) - 1).withColumn("last", F.count("*").over(Window.partitionBy("series_id")) - 1)
    short = sizes.where((F.col("size") < lookback) & (F.col("chunk") > 0) & (F.col("chunk") < F.col("last"))).first()
    if short is not None:
        raise ValueError(f"a chunk of series {short['series_id']} has {short['size']} rows; choose fewer chunks or a shorter look-back than {lookback}")
    rows = rows.join(sizes.select("series_id", "part", "chunk", "size"), ["series_id", "part"])
    ends = Window.partitionBy("series_id", "chunk")
    near = rows.withColumn("from_end", F.row_number().over(ends.orderBy(F.desc("t"), F.desc("nth")))).withColumn("from_start", F.row_number().over(ends.orderBy("t", "nth")))
    before = near.where(F.col("from_end") <= lookback).withColumns({"chunk": F.col("chunk") + 1, "side": F.lit(-1)})
    after = near.where(F.col("from_start") <= lookback).withColumns({"chunk": F.col("chunk") - 1, "side": F.lit(1)})
    cols = [*rows.columns, "side"]
    return rows.withColumn("side", F.lit(0)).select(cols).unionByName(before.select(cols)).unionByName(after.where("chunk >= 0").select(cols))


class _Chunk:
    """A chunk's rows in order, with scores and predecessors; `left` rows come before its own."""

    def __init__(self, table: pa.Table, b: SpeedBounds, p: Params):
        table = table.sort_by([("side", "ascending"), ("t", "ascending"), ("nth", "ascending")])
        self.table, side = table, table.column("side").to_numpy()
        self.left, self.own = int((side < 0).sum()), int((side == 0).sum())
        self.t_us, self.x = table.column("t").cast(pa.timestamp("us", "UTC")).cast(pa.int64()).to_numpy(), matrix(table.column("x"))
        self.b, self.p = own_bounds(table, b, self.x.shape[1]), p
        # Times count from the chunk's first row, so exponents stay small.
        self.t = (self.t_us - self.t_us[0]) / 1e6 / self.b.unit
        n = self.left + self.own
        mu, sd = (np.array(table.column(c)[0].as_py(), float) for c in ("mu", "sd"))
        self.s = paths.scores(self.x[:n], mu, sd, p.alpha, p.kind) if p.soft else np.ones(n)
        self.good = np.isfinite(self.x[:n]).all(axis=1)
        beta = p.beta if p.soft else 0.0
        self.into = []
        for i, found in enumerate(paths.predecessors(self.x[:n], self.t[:n], self.b, p.k, p.max_lookback)):
            self.into.append([(j, float(self.s[i]) * exp(-beta * (self.t[i] - self.t[j]))) for j in found])

    def key(self):
        return self.table.column("series_id")[0].as_py(), self.table.column("chunk")[0].as_py()

    def tail(self, lookback: int) -> range:
        return range(max(self.left, self.left + self.own - lookback), self.left + self.own)

    def replay(self, entering: np.ndarray):
        """dp and prev of own rows, given the weights of the rows before."""
        dp = np.concatenate([entering, np.full(self.own, -np.inf)])
        prev = np.arange(self.left + self.own)
        for i in range(self.left, self.left + self.own):
            if self.good[i]:
                best, at = float(self.s[i]), i
                for j, w in self.into[i]:
                    if dp[j] + w > best + TIE:
                        best, at = dp[j] + w, j
                dp[i], prev[i] = best, at
        return dp, prev


def _transfer(b: SpeedBounds, p: Params):
    """Per chunk: the map from entering weights to those of its last rows, row by row."""

    def run(table: pa.Table) -> pa.Table:
        c = _Chunk(table, b, p)
        m = np.full((c.left + c.own, c.left + 1), -np.inf)
        m[np.arange(c.left), np.arange(c.left)] = 0.0
        for i in range(c.left, c.left + c.own):
            if c.good[i]:
                m[i, -1] = c.s[i]
                for j, w in c.into[i]:
                    np.maximum(m[i], m[j] + w, out=m[i])
        rows = c.tail(p.max_lookback)
        sid, chunk = c.key()
        return pa.table({"series_id": [sid], "chunk": pa.array([chunk], pa.int32()), "left": pa.array([c.left], pa.int32()), "m": pa.array([m[list(rows)].tobytes()], pa.binary())})

    return run, f"{_IDS}, left int, m binary"


def _entering(table: pa.Table) -> pa.Table:
    """Per series: apply the chunks' maps in order."""
    table = table.sort_by("chunk")
    out, h = [], np.zeros(0)
    for left, m in zip(table.column("left").to_pylist(), table.column("m").to_pylist(), strict=True):
        h = h[len(h) - left :]
        out.append(h.tobytes())
        m = np.frombuffer(m, float).reshape(-1, left + 1)
        # A short first chunk hands on all rows it knows of.
        h = np.concatenate([h, (m + np.append(h, 0.0)).max(axis=1)])
    return pa.table({"series_id": table.column("series_id"), "chunk": table.column("chunk"), "h": pa.array(out, pa.binary())})


def _pointers(b: SpeedBounds, p: Params):
    """Per chunk: the best own end, and for each of the last rows (and that end) the row before
    the chunk from which its path came, counted back from the chunk's start (0: it began here)."""

    def run(table: pa.Table) -> pa.Table:
        c = _Chunk(table.drop_columns(["h"]), b, p)
        dp, prev = c.replay(np.frombuffer(table.column("h")[0].as_py(), float))
        came = np.zeros(c.left + c.own, np.int64)
        for i in range(c.left, c.left + c.own):
            j = prev[i]
            came[i] = 0 if j == i else c.left - j if j < c.left else came[j]
        own = dp[c.left :]
        top = own.max() if len(own) else -np.inf
        end = int(np.flatnonzero(own >= top - TIE)[0]) if np.isfinite(top) else -1
        rows = list(c.tail(p.max_lookback))
        sid, chunk = c.key()
        return pa.table({"series_id": [sid], "chunk": pa.array([chunk], pa.int32()), "top": pa.array([float(top)]), "end": pa.array([c.own - end if end >= 0 else 0], pa.int64()), "end_came": pa.array([int(came[c.left + end]) if end >= 0 else 0], pa.int64()), "came": pa.array([came[rows].tolist()], pa.list_(pa.int64()))})

    return run, f"{_IDS}, top double, end long, end_came long, came array<long>"


def _exits(table: pa.Table) -> pa.Table:
    """Per series: the row where the kept path leaves each chunk, counted back from the chunk's
    end (0: the path does not pass)."""
    table = table.sort_by("chunk")
    r = table.to_pylist()
    tops = np.array([x["top"] for x in r])
    out = np.zeros(len(r), np.int64)
    if len(r) and np.isfinite(tops).any():
        k = int(np.flatnonzero(tops >= tops.max() - TIE)[0])
        back, came = r[k]["end"], r[k]["end_came"]
        while True:
            out[k] = back
            if came == 0:
                break
            back, k = came, k - 1
            while back > len(r[k]["came"]) and k > 0:  # past a short chunk
                back, k = back - len(r[k]["came"]), k - 1
            came = r[k]["came"][len(r[k]["came"]) - back]
    return pa.table({"series_id": table.column("series_id"), "chunk": table.column("chunk"), "leave": pa.array(out)})


def _mark(b: SpeedBounds, p: Params):
    """Per chunk: own rows with score, dp, prev and the keep flag."""

    def run(table: pa.Table) -> pa.Table:
        leave = table.column("leave")[0].as_py()
        c = _Chunk(table.drop_columns(["h", "leave"]), b, p)
        dp, prev = c.replay(np.frombuffer(table.column("h")[0].as_py(), float))
        keep, i = np.zeros(c.left + c.own, bool), c.left + c.own - leave
        while leave and i >= c.left:
            keep[i] = True
            if prev[i] == i:
                break
            i = prev[i]
        own = slice(c.left, c.left + c.own)
        rows = c.table.slice(c.left, c.own)
        return pa.table({"series_id": rows.column("series_id"), "chunk": rows.column("chunk"), "nth": rows.column("nth"), "t": rows.column("t"), "x": as_lists(c.x[own]), "keep": pa.array(keep[own]), "score": pa.array(c.s[own]), "dp": pa.array(dp[own])})

    return run, f"{_IDS}, nth long, t timestamp, x array<double>, keep boolean, score double, dp double"


def _repair(edge_policy: str):
    """Per chunk: repair between kept rows; p_* and n_* are the nearest kept rows beside it."""

    def run(table: pa.Table) -> pa.Table:
        table = table.sort_by([("t", "ascending"), ("nth", "ascending")])
        t = table.column("t").cast(pa.timestamp("us", "UTC")).cast(pa.int64()).to_numpy().astype(float)
        x, keep = matrix(table.column("x")), table.column("keep").to_numpy()
        sides = []
        for name in ("p", "n"):
            at = table.column(name)[0].as_py()
            sides.append((np.array([at["x"]], float), np.array([at["t"].timestamp() * 1e6])) if at is not None else (np.zeros((0, x.shape[1])), np.zeros(0)))
        full_x = np.concatenate([sides[0][0], x, sides[1][0]])
        full_t = np.concatenate([sides[0][1], t, sides[1][1]])
        full_k = np.concatenate([np.ones(len(sides[0][1]), bool), keep, np.ones(len(sides[1][1]), bool)])
        base = full_t[0] if len(full_t) else 0.0
        clean = paths.interpolate(full_x, full_t - base, full_k, edge_policy)[len(sides[0][1]) : len(sides[0][1]) + len(t)]
        return pa.table({"series_id": table.column("series_id"), "t": table.column("t"), "x": table.column("x"), "x_clean": as_lists(clean), "is_dirty": pa.array(~keep), "score": table.column("score"), "dp": table.column("dp"), "prev": pa.nulls(len(t), pa.int32())})

    return run


def clean_chunked(df: DataFrame, b: SpeedBounds, p: Params, n_chunks: int, limits: DataFrame | None = None) -> DataFrame:
    """The result of `clean_batch` with the same parameters (p.max_lookback must be set), without
    a task that sees a whole series; column prev is null."""
    if p.max_lookback is None or b.unit is None or p.gap != "time" or p.accel is not None or p.on_break != "single_root":
        raise ValueError("chunks need max_lookback, bounds with a time unit, gaps in time and a single root")
    slim = df.select(F.col("series_id").cast("string").alias("series_id"), F.col("t").cast("timestamp").alias("t"), F.col("x").cast("array<double>").alias("x"))
    rows = chunks_of(slim, n_chunks, p.max_lookback).join(global_moments(slim).drop("n"), "series_id")
    rows = stash(limited(rows, limits).drop("part", "size"), "chunked")
    keys, path_rows = ["series_id", "chunk"], rows.where("side <= 0")
    maps = stash(path_rows.groupBy(*keys).applyInArrow(*_transfer(b, p)), "transfers")
    entering = stash(maps.groupBy("series_id").applyInArrow(_entering, f"{_IDS}, h binary"), "entering")
    known = path_rows.join(entering, keys)
    came = stash(known.groupBy(*keys).applyInArrow(*_pointers(b, p)), "pointers")
    leaves = came.groupBy("series_id").applyInArrow(_exits, f"{_IDS}, leave long")
    marked = stash(known.join(leaves, keys).groupBy(*keys).applyInArrow(*_mark(b, p)), "marked")
    # The nearest kept rows beside a chunk: a row per chunk and series.
    node = F.when(F.col("keep"), F.struct("t", "x"))
    ends = marked.groupBy(*keys).agg(F.min(node).alias("first"), F.max(node).alias("last"))
    w = Window.partitionBy("series_id").orderBy("chunk")
    beside = ends.select(*keys, F.last("last", ignorenulls=True).over(w.rowsBetween(Window.unboundedPreceding, -1)).alias("p"), F.first("first", ignorenulls=True).over(w.rowsBetween(1, Window.unboundedFollowing)).alias("n"))
    return marked.join(beside, keys).groupBy(*keys).applyInArrow(_repair(p.edge_policy), CLEANED)
