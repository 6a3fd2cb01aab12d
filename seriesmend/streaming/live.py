"""The online methods as live queries: keyed state holds the window and the last cleaned row."""

from __future__ import annotations

import pickle

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming.state import GroupStateTimeout

from ..kernels import paths
from ..model import Params, SpeedBounds
from ..operators.causal import CausalModel, causal_scores

OUT = "series_id string, t timestamp, x array<double>, x_clean array<double>, is_dirty boolean"


def clean_stream(rows: DataFrame, b: SpeedBounds, p: Params = Params(), watermark: str = "10 minutes", idle_s: float = 86400.0, model: CausalModel | None = None, w_stats: float = 0.5) -> DataFrame:
    """rows (series_id, t, x) -> cleaned rows, a window behind the watermark.

    Rows wait in state until the watermark passes them, so the result does not depend on the
    order of arrival; later rows are dropped by the watermark.  A row leaves when its window is
    full of such rows.  A series that stays silent for idle_s seconds of event time has ended: its
    last rows leave with shrinking windows and its state goes, so what comes after begins anew.
    The result is that of the replay over each stretch without such a pause.  `flush_rows`
    end every series at once.

    b.unit must be given, since a stream has no median step.  model: score rows with the causal
    model as well (weight 1 - w_stats); it is part of the query, so a query has one model."""
    if b.unit is None:
        raise ValueError("a live query needs bounds with a time unit")
    if not 0 <= w_stats <= 1:
        raise ValueError("w_stats must lie in [0, 1]")

    def step(key, batches, state):
        # buffer: (t, x) not yet left; last: the last cleaned row; raw: the raw row before the buffer
        buffer, last, raw = pickle.loads(state.get[0]) if state.exists else ([], None, None)
        mark = state.getCurrentWatermarkMs() * 1000
        for pdf in batches:
            # Spark itself lets late rows of one more batch through.
            buffer += [(ts.value // 1000, list(x)) for ts, x in zip(pdf["t"], pdf["x"], strict=True) if x is not None and len(x) and (ts.value // 1000 > mark or mark <= 0)]
        buffer.sort(key=lambda r: r[0])
        ended, out, idle = state.hasTimedOut, [], int(idle_s * 1e6)
        while buffer:
            if last is not None and buffer[0][0] - last[0] > idle:
                last = raw = None
            # The rows up to the next pause; it is a pause for good once the watermark has passed it.
            cut = next((q + 1 for q in range(len(buffer) - 1) if buffer[q + 1][0] - buffer[q][0] > idle), len(buffer))
            whole = ended or (cut < len(buffer) and mark >= buffer[cut - 1][0] + idle)
            ready, at = cut if whole else int(np.searchsorted([r[0] for r in buffer[:cut]], mark, side="right")), 0
            while at < ready and (whole or ready - at >= p.window):
                span = buffer[at : min(at + p.window, ready)]
                x, t = np.array([r[1] for r in span], float), np.array([r[0] for r in span], float) / 1e6 / b.unit
                bounds = b.for_dims(x.shape[1])
                s = paths.scores(np.nan_to_num(x), *paths.moments(x), p.alpha, p.kind)
                if model is not None:
                    before = x[:0] if raw is None else np.array([raw], float)
                    s = w_stats * s + (1 - w_stats) * causal_scores(np.concatenate([before, x]), model)[len(before) :]
                a = paths.best_anchor(x, t, s, bounds, p)
                clean, changed = paths.egress(None if last is None else np.array(last[1]), None if last is None else last[0] / 1e6 / b.unit, x[0], t[0], x[a] if a is not None else None, t[a] if a is not None else None, bounds)
                out.append((key[0], pd.Timestamp(span[0][0] * 1000), span[0][1], clean.tolist(), bool(changed)))
                last, raw = (span[0][0], clean.tolist()), span[0][1]
                at += 1
            buffer = buffer[at:]
            if not whole:
                break
            last = raw = None
        if ended:
            state.remove()
        else:
            state.update((pickle.dumps((buffer, last, raw)),))
            newest = max([r[0] for r in buffer] + ([last[0]] if last else [0]))
            state.setTimeoutTimestamp(max(newest // 1000 + int(idle_s * 1000), state.getCurrentWatermarkMs()) + 1)
        yield pd.DataFrame(out, columns=["series_id", "t", "x", "x_clean", "is_dirty"])

    timed = rows.withWatermark("t", watermark)
    return timed.groupBy("series_id").applyInPandasWithState(step, OUT, "state binary", "append", GroupStateTimeout.EventTimeTimeout)


def flush_rows(spark: SparkSession, after: str, series_id: str = "~flush") -> DataFrame:
    """A row without values far after `after` for a series of its own: written to the stream's
    source, it moves the watermark past every pause, so that all series end and leave."""
    return spark.range(1).select(F.lit(series_id).alias("series_id"), (F.lit(after).cast("timestamp") + F.expr("INTERVAL 100 YEARS")).alias("t"), F.expr("CAST(NULL AS array<double>)").alias("x"))


def running_quality(cleaned: DataFrame, watermark: str = "10 minutes", width: str = "1 hour") -> DataFrame:
    """series_id, start, rows, changed per tumbling window, for output mode `update` or `append`."""
    d = cleaned.withWatermark("t", watermark).groupBy(F.window("t", width).alias("w"), "series_id")
    return d.agg(F.count("*").alias("rows"), F.count_if("is_dirty").alias("changed")).select("series_id", F.col("w.start").alias("start"), "rows", "changed")
