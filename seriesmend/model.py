"""Parameters shared by batch, online and streaming cleaners."""

from __future__ import annotations

from dataclasses import dataclass, replace
from math import inf

#: Series form: one row per observation, ordered by t inside series_id.
SERIES = "series_id string, t timestamp, x array<double>"
#: What cleaners return.
CLEANED = "series_id string, t timestamp, x array<double>, x_clean array<double>, is_dirty boolean, score double, dp double, prev int"


@dataclass(frozen=True)
class SpeedBounds:
    """Hard constraint on the speed between two kept rows.

    mode `signed`: the difference of a one-dimensional series; `norm`: the Euclidean norm of
    the difference; `per_dim`: every component's difference.  Time is in units of `unit`
    seconds, or in each series' median sampling step when unit is None."""

    lo: float = -inf
    hi: float = inf
    mode: str = "signed"
    unit: float | None = None

    def with_limits(self, lo: float, hi: float) -> SpeedBounds:
        return replace(self, lo=float(lo), hi=float(hi))

    @staticmethod
    def monotone() -> SpeedBounds:
        return SpeedBounds(0.0, inf, "signed")

    def for_dims(self, d: int) -> SpeedBounds:
        return replace(self, mode="norm", lo=max(self.lo, 0.0)) if d > 1 and self.mode == "signed" else self


@dataclass(frozen=True)
class Params:
    """Defaults of all cleaners; K None keeps every feasible predecessor.

    max_lookback None searches all earlier rows, as the offline method is defined; the chunked
    strategy needs a limit.

    gap: temporal decay over `time` (in median steps) or `index`.  max_lookback limits how far
    back predecessors are sought, in rows.  edge_policy: rows outside the kept range `hold`
    the nearest kept value or `keep` their own."""

    alpha: float = 0.01
    beta: float = 0.1
    k: int | None = 5
    gap: str = "time"
    kind: str = "abs"
    soft: bool = True
    max_lookback: int | None = None
    edge_policy: str = "hold"
    on_break: str = "single_root"
    window: int = 10
    anchor: str = "successor"
    search: str = "direct"
    accel: tuple[float, float] | None = None

    def __post_init__(self):
        for name, ok in (("gap", ("time", "index")), ("kind", ("abs", "signed_z")), ("edge_policy", ("hold", "keep")), ("on_break", ("single_root", "segments")), ("anchor", ("successor", "terminal")), ("search", ("direct", "tree", "literal", "envelope"))):
            if getattr(self, name) not in ok:
                raise ValueError(f"{name} must be one of {ok}")
        if self.k is not None and self.k < 1 or self.window < 2:
            raise ValueError("k must be at least 1 and window at least 2")


#: Margin under which two path weights count as equal (ties go to the nearer predecessor).
TIE = 1e-12
#: Slack of the speed test, for speeds that hit a bound exactly.
EDGE = 1e-12
