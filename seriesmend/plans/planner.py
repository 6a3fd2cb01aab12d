"""Choice of method and strategy before a plan is built."""

from __future__ import annotations

from dataclasses import replace

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..model import Params, SpeedBounds
from ..operators import batch, causal, chunked, online

#: Rows of one series that a grouped kernel takes at most; longer ones are cut in time.
MAX_GROUP_ROWS = 2_000_000
#: Rows of a chunk, and the look-back that chunks use where none is given.
CHUNK_ROWS, CHUNK_LOOKBACK = 500_000, 64
TREE_WINDOW = 64


def choose(df: DataFrame, online: bool = False, window: int = 10, max_group_rows: int = MAX_GROUP_ROWS) -> dict:
    """method, search, strategy and chunks for a frame in series form (one count job)."""
    r = df.groupBy("series_id").agg(F.count("*").alias("n"), F.max(F.size("x")).alias("d")).agg(F.max("n").alias("n"), F.max("d").alias("d"), F.sum("n").alias("rows")).first()
    method = ("causal" if (r["d"] or 1) > 1 else "stream") if online else "batch"
    long = not online and (r["n"] or 0) > max_group_rows
    rows = min(CHUNK_ROWS, max(max_group_rows // 4, 1))
    return {"method": method, "search": "tree" if online and window >= TREE_WINDOW else "direct", "strategy": "chunked" if long else "grouped", "chunks": max(1, -(-(r["rows"] or 0) // rows))}


def clean(df: DataFrame, b: SpeedBounds, p: Params = Params(), live: bool = False, limits: DataFrame | None = None, max_group_rows: int = MAX_GROUP_ROWS) -> DataFrame:
    """Clean by the method and strategy that `choose` names: offline in batch, grouped by series
    or in chunks; online by the plain method for one dimension, the causal one for more."""
    plan = choose(df, live, p.window, max_group_rows)
    if plan["method"] == "causal":
        return causal.clean_causal(df, b, causal.train(df), replace(p, search=plan["search"]), limits=limits)
    if plan["method"] == "stream":
        return online.clean_stream_batch(df, b, replace(p, search=plan["search"]), limits)
    if plan["strategy"] == "chunked":
        return chunked.clean_chunked(df, b, replace(p, max_lookback=p.max_lookback or CHUNK_LOOKBACK), plan["chunks"], limits)
    return batch.clean_batch(df, b, p, limits)
