"""Segmentation methods and outlier detectors that the combined cone is compared with.

A segmenter takes the positions and values of one chunk without the flagged points, and each value's bounds, and gives
(index, intercept, slope) of its segments.  A detector gives a mask of outliers.  Lines are least squares (the ends' line for
extreme points); points that the line misses become outliers afterwards, whatever the segmenter.
"""

from __future__ import annotations

import heapq

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import ROUNDERS, ErrorBound
from ..sources.series import SeriesSpec, long_form
from .cone import grow_segments, two_pass_marks


class Fits:
    """Least-squares lines of any run of points from prefix sums, and whether they keep all points of the run."""

    def __init__(self, pos, v, lo, hi):
        self.p, self.v, self.lo, self.hi = pos.astype(float), v, lo, hi
        z = lambda x: np.concatenate([[0.0], np.cumsum(x)])
        self.base = self.p[0] if len(v) else 0.0
        x = self.p - self.base
        self.sx, self.sy, self.sxx, self.sxy = z(x), z(v), z(x * x), z(x * v)

    def line(self, i: int, j: int) -> tuple[float, float]:
        """(intercept at the first point, slope) of points i to j - 1."""
        n = j - i
        if n == 1:
            return float(self.v[i]), 0.0
        x, y = self.sx[j] - self.sx[i], self.sy[j] - self.sy[i]
        d = n * (self.sxx[j] - self.sxx[i]) - x * x
        b = 0.0 if d <= 0 else (n * (self.sxy[j] - self.sxy[i]) - x * y) / d
        return float((y - b * x) / n + b * (self.p[i] - self.base)), float(b)

    def misses(self, i: int, j: int) -> np.ndarray:
        a, b = self.line(i, j)
        f = a + b * (self.p[i:j] - self.p[i])
        return np.maximum(self.lo[i:j] - f, f - self.hi[i:j])

    def holds(self, i: int, j: int) -> bool:
        return j - i <= 2 or bool(self.misses(i, j).max() <= 0)

    def out(self, cuts: list[int]) -> list[tuple[int, float, float]]:
        return [(i, *self.line(i, j)) for i, j in zip(cuts[:-1], cuts[1:], strict=True)]


def fixed(pos, v, lo, hi, width: int = 50):
    if not len(v):
        return []
    f = Fits(pos, v, lo, hi)
    block = (pos - pos[0]) // width
    return f.out([0, *(np.flatnonzero(np.diff(block)) + 1).tolist(), len(v)])


def top_down(pos, v, lo, hi):
    """A run that its line does not keep is split at the point missed most, again and again."""
    if not len(v):
        return []
    f, todo, cuts = Fits(pos, v, lo, hi), [(0, len(v))], {0, len(v)}
    while todo:
        i, j = todo.pop()
        if j - i <= 2 or f.holds(i, j):
            continue
        cut = min(max(i + 1 + int(np.argmax(f.misses(i, j)[1:-1])), i + 1), j - 1)
        cuts.add(cut)
        todo += [(i, cut), (cut, j)]
    return f.out(sorted(cuts))


def _merge(f: Fits, cuts: list[int]) -> list[int]:
    """Neighbours are merged, the one with the least worst miss first, while the line keeps the merged run."""
    nxt = dict(zip(cuts[:-1], cuts[1:], strict=True))
    prev = {b: a for a, b in nxt.items()}
    heap: list[tuple[float, int, int, int]] = []

    def offer(a: int) -> None:
        b = nxt.get(a)
        c = nxt.get(b) if b is not None else None
        if c is not None:
            worst = 0.0 if c - a <= 2 else float(f.misses(a, c).max())
            if worst <= 0:
                heapq.heappush(heap, (worst, a, b, c))

    for a in cuts[:-1]:
        offer(a)
    while heap:
        _, a, b, c = heapq.heappop(heap)
        if nxt.get(a) != b or nxt.get(b) != c:
            continue
        nxt[a] = c
        del nxt[b]
        prev[c] = a
        offer(a)
        if a in prev:
            offer(prev[a])
    out, at = [cuts[0]], cuts[0]
    while at in nxt:
        at = nxt[at]
        out.append(at)
    return out


def bottom_up(pos, v, lo, hi):
    if not len(v):
        return []
    f = Fits(pos, v, lo, hi)
    return f.out(_merge(f, [*range(0, len(v), 2), len(v)] if len(v) > 1 else [0, 1]))


def swab(pos, v, lo, hi, segments: int = 6, window: int = 60):
    """Bottom-up inside a window; the first segment leaves, and as many points come in."""
    n = len(v)
    if not n:
        return []
    f, cuts, start, end = Fits(pos, v, lo, hi), [0], 0, min(n, window)
    while start < n:
        inner = _merge(f, [*range(start, end, 2), end] if end - start > 1 else [start, end])
        if end == n and len(inner) <= 2:
            cuts += inner[1:]
            break
        if len(inner) - 1 < segments and end < n:
            end = min(n, end + window // 2)
            continue
        if end == n:
            cuts += inner[1:]
            break
        cuts.append(inner[1])
        end = min(n, end + inner[1] - start)
        start = inner[1]
    return f.out(cuts)


def sliding(pos, v, lo, hi, total: float | None = None):
    """A run grows until the summed misses of its line pass ``total`` (nothing may miss if it is not given)."""
    n, cuts, i = len(v), [0], 0
    if not n:
        return []
    f, limit = Fits(pos, v, lo, hi), 0.0 if total is None else total
    while i < n:
        j, step = min(n, i + 2), 1
        while j < n and np.maximum(f.misses(i, j + step if j + step <= n else n), 0).sum() <= limit:
            j, step = min(n, j + step), step * 2
        while j < n and np.maximum(f.misses(i, j + 1), 0).sum() <= limit:
            j += 1
        cuts.append(j)
        i = j
    return f.out(cuts)


def extreme(pos, v, lo, hi):
    """Cuts at local extremes whose neighbours both differ by the bound or more; a run's line joins its ends."""
    n = len(v)
    if not n:
        return []
    cuts = [0]
    if n > 2:
        mid, width = v[1:-1], (hi - lo)[1:-1] / 2
        turn = (mid - v[:-2]) * (v[2:] - mid) < 0
        far = (np.abs(mid - v[:-2]) >= width) & (np.abs(v[2:] - mid) >= width)
        cuts += (np.flatnonzero(turn & far) + 1).tolist()
    cuts.append(n)
    out = []
    for i, j in zip(cuts[:-1], cuts[1:], strict=True):
        b = 0.0 if j - i == 1 else (v[j - 1] - v[i]) / (pos[j - 1] - pos[i])
        out.append((i, float(v[i]), float(b)))
    return out


def cone(pos, v, lo, hi, slope: str = "bf16"):
    first = v.astype(np.float32).astype(float)
    segs, _ = grow_segments(pos.tolist(), lo.tolist(), hi.tolist(), first.tolist(), 1, ROUNDERS[slope], skip=False)
    return [(i, float(first[i]), b) for i, b in segs]


SEGMENTERS = {"fixed50": fixed, "top_down": top_down, "bottom_up": bottom_up, "extreme": extreme, "swab": swab, "sliding": sliding, "cone": cone}


# detectors ---------------------------------------------------------------------------------------


def detect_none(pos, v, bound: ErrorBound) -> np.ndarray:
    return np.zeros(len(v), bool)


def detect_density(pos, v, bound: ErrorBound, win: int = 10, min_nb: int = 3) -> np.ndarray:
    """A point is an outlier if every window of ``win`` points that holds it has fewer than ``min_nb`` other points
    inside its bound."""
    n = len(v)
    if n == 0:
        return np.zeros(0, bool)
    lo, hi = bound.range_of(v)
    best = np.zeros(n, int)
    for shift in range(win):  # the window starts ``shift`` points before the point
        count = np.zeros(n, int)
        inside = np.arange(n) - shift
        ok = (inside >= 0) & (inside + win <= n) if n >= win else np.ones(n, bool)
        for j in range(-shift, win - shift):
            if j:
                at = np.arange(n) + j
                there = (at >= 0) & (at < n)
                w = v[np.clip(at, 0, n - 1)]
                count += there & (w >= lo) & (w <= hi)
        best = np.maximum(best, np.where(ok, count, 0))
    return best < min_nb


def detect_cone(pos, v, bound: ErrorBound, min_len: int = 5) -> np.ndarray:
    lo, hi = bound.range_of(v)
    marks = two_pass_marks(pos.tolist(), lo.tolist(), hi.tolist(), v.astype(np.float32).astype(float).tolist(), min_len, ROUNDERS["bf16"])
    mask = np.zeros(len(v), bool)
    mask[sorted(marks)] = True
    return mask


def detect_vopt(v: np.ndarray, k: int, buckets: int) -> list[int]:
    """The ``k`` points whose removal lowers the error of the best histogram of ``buckets`` runs the most: a dynamic
    program over points, removals and buckets.  For short runs, as a reference."""
    n = len(v)
    inf = float("inf")
    cost = np.full((n + 1, k + 1, buckets + 1), inf)
    back: dict = {}
    cost[0, 0, 0] = 0.0
    best_run: dict[tuple[int, int], list[tuple[float, tuple[int, ...]]]] = {}

    def runs(i: int, j: int):
        """Error of points i..j-1 as one bucket without r of them, for each r: the farthest from a trimmed mean go."""
        if (i, j) not in best_run:
            seg, out = v[i:j], []
            order = np.argsort(seg, kind="stable")
            for r in range(min(k, j - i) + 1):
                # what stays is a run of the sorted values
                choices = []
                for a in range(r + 1):
                    stay = order[a : len(order) - (r - a)]
                    choices.append((float(((seg[stay] - seg[stay].mean()) ** 2).sum()) if len(stay) else 0.0, tuple(sorted(set(range(i, j)) - {i + int(s) for s in stay}))))
                out.append(min(choices))
            best_run[i, j] = out
        return best_run[i, j]

    for j in range(1, n + 1):
        for b in range(1, buckets + 1):
            for i in range(j):
                for r, (err, gone) in enumerate(runs(i, j)):
                    for before in range(k - r + 1):
                        c = cost[i, before, b - 1] + err
                        if c < cost[j, before + r, b] - 1e-12:
                            cost[j, before + r, b] = c
                            back[j, before + r, b] = (i, before, b - 1, gone)
    state = min(((cost[n, k, b], (n, k, b)) for b in range(1, buckets + 1)), default=(inf, None))[1]
    gone: list[int] = []
    while state in back:
        i, before, b, some = back[state]
        gone += some
        state = (i, before, b)
    return sorted(gone)


DETECTORS = {"none": detect_none, "density": detect_density, "cone": detect_cone}


def fixed_native(points: DataFrame, spec: SeriesSpec, width: int = 50) -> DataFrame:
    """Fixed runs with built-in regression: (tags, col, start, n, a, b), a at the run's first position."""
    start = F.expr(f"pos div {width} * {width}")
    g = long_form(points, spec).withColumn("start", start).groupBy(*spec.tags, "col", "start")
    x = (F.col("pos") - F.col("start")).cast("double")
    return g.agg(F.count(F.lit(1)).alias("n"), F.coalesce(F.regr_intercept(F.col("v"), x), F.avg("v")).alias("a"), F.coalesce(F.regr_slope(F.col("v"), x), F.lit(0.0)).alias("b"))


def extreme_native(points: DataFrame, spec: SeriesSpec, bound: ErrorBound) -> DataFrame:
    """Runs between extremes with window functions: (tags, col, start, n)."""
    w = Window.partitionBy(*spec.tags, "col").orderBy("pos")
    p = long_form(points, spec).withColumns({"before": F.lag("v").over(w), "after": F.lead("v").over(w)})
    half = F.lit(bound.eps) if bound.kind == "abs" else F.abs(F.col("v")) * ((1 + bound.eps) - 1 / (1 + bound.eps)) / 2
    turn = ((F.col("v") - F.col("before")) * (F.col("after") - F.col("v")) < 0) & (F.abs(F.col("v") - F.col("before")) >= half) & (F.abs(F.col("after") - F.col("v")) >= half)
    cut = p.withColumn("g", F.sum(F.coalesce(turn, F.lit(False)).cast("int")).over(w.rowsBetween(Window.unboundedPreceding, 0)))
    return cut.groupBy(*spec.tags, "col", "g").agg(F.min("pos").alias("start"), F.count(F.lit(1)).alias("n")).drop("g")
