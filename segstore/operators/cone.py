"""One-pass shrinking cone with outlier skipping, on the positions and values of one chunk.

A segment starts at an anchor.  Each further point narrows the interval of slopes that keep all points of the segment
inside their bounds.  A point that would empty the interval is held: if the next one fits, the held one is an outlier;
if not, the segment ends before the held point, or, when it is shorter than ``min_seg_len``, its anchor is an outlier
and the points after it are read again.
"""

from __future__ import annotations

import math

import numpy as np

from ..functions.bounds import ROUNDERS, ErrorBound

INF = math.inf


def grow_segments(pos: list, lo: list, hi: list, anchor: list, min_len: int, rounder, skip: bool = True, tail: str = "segment", revise: bool = False):
    """Segments as (index, slope) and the set of outlier indexes, for points in order of position."""
    return grow_until(pos, lo, hi, anchor, min_len, rounder, frozenset(), skip, tail, revise)[:2]


def grow_until(pos: list, lo: list, hi: list, anchor: list, min_len: int, rounder, known, skip: bool = True, tail: str = "segment", revise: bool = False):
    """As ``grow_segments``, and the index where it ended: the first anchor that is in ``known``, or the number of points."""
    n, s = len(pos), 0
    segments: list[tuple[int, float]] = []
    outliers: set[int] = set()
    while s < n and s not in known:
        a, p0 = anchor[s], pos[s]
        raw_lo, raw_hi, low, high = -INF, INF, -INF, INF
        held, t, restart = -1, s + 1, -1
        marked: list[int] = []
        while t < n:
            d = pos[t] - p0
            x, y = (lo[t] - a) / d, (hi[t] - a) / d
            # rounding is monotone, so only a bound that moves is rounded
            new_low = rounder(x, 1) if x > raw_lo else low
            new_high = rounder(y, -1) if y < raw_hi else high
            if new_low <= new_high:
                if held >= 0:
                    marked.append(held)
                    held = -1
                if x > raw_lo:
                    raw_lo, low = x, new_low
                if y < raw_hi:
                    raw_hi, high = y, new_high
                t += 1
            elif not skip:
                held, restart = t, t
                break
            elif held < 0:
                held = t
                t += 1
            elif held - s >= min_len:
                restart = held
                break
            else:
                restart = s + 1
                break
        if restart == s + 1 and skip and held - s < min_len and t < n:
            outliers.add(s)
            if not revise:
                outliers.update(marked)
            s = restart
            continue
        outliers.update(marked)
        if restart < 0:  # the end of the chunk
            if held >= 0:
                outliers.add(held)
            restart = n
            if tail == "outlier" and skip and n - s < min_len:
                outliers.update(range(s, n))
                break
        slope = 0.0 if low == -INF else rounder((low + high) / 2, 0)
        segments.append((s, min(max(slope, low), high) if low > -INF else 0.0))
        s = restart
    return segments, outliers, s


def needed_of(pos: np.ndarray, lo: np.ndarray, hi: np.ndarray, anchor: np.ndarray, s: int, outliers: set[int], min_len: int) -> np.ndarray:
    """Indexes of the points with which the cone open at ``s`` goes on as with all: its first ones (a short segment is read again),
    those that bound its slopes, and the last two (one may be held)."""
    n = len(pos)
    keep = {*range(s, min(n, s + min_len + 2)), *range(max(s, n - 2), n)}
    fit = np.setdiff1d(np.arange(s + 1, n), np.fromiter(outliers, np.int64, len(outliers)))
    if len(fit):
        d = pos[fit] - pos[s]
        keep |= {int(fit[((lo[fit] - anchor[s]) / d).argmax()]), int(fit[((hi[fit] - anchor[s]) / d).argmin()])}
    return np.array(sorted(keep))


def two_pass_marks(pos, lo, hi, anchor, min_len: int, rounder) -> set[int]:
    """The cone as a detector only: the outliers of the first of two passes."""
    return grow_segments(pos, lo, hi, anchor, min_len, rounder)[1]


def ranges(pos: np.ndarray, v: np.ndarray, bound: ErrorBound):
    """Points in order of position: (pos, v, finite, lo, hi, value as an anchor, whether it can be one)."""
    order = np.argsort(pos, kind="stable")
    pos, v = pos[order].astype(np.int64), v[order].astype(np.float64)
    with np.errstate(all="ignore"):
        finite = np.isfinite(v)
        lo, hi = bound.range_of(np.where(finite, v, 0.0))
        first = np.where(finite, v, 0.0).astype(np.float32).astype(np.float64)
        usable = finite & (first >= lo) & (first <= hi) & np.isfinite(first)
    return pos, v, finite, lo, hi, first, usable


def compress_chunk(pos: np.ndarray, v: np.ndarray, bound: ErrorBound, min_len: int = 5, slope: str = "bf16", skip: bool = True, tail: str = "segment", revise: bool = False, segmenter=None, detector=None):
    """Segments and outliers of one chunk.

    Returns (segments, outliers): segments have pos, n, a, b, lead; outliers pos, seg_pos, a, b, q, raw, escaped.
    ``segmenter`` and ``detector`` replace the combined pass: detector(pos, v, bound) gives a mask of outliers, segmenter(pos, v,
    lo, hi) gives (index, a, b) triples on the points that are left.
    """
    pos, v, finite, lo, hi, first, usable = ranges(pos, v, bound)
    rounder = ROUNDERS[slope]
    at = np.flatnonzero(usable)
    if detector is not None:
        flagged = detector(pos[at], v[at], bound)
        at = at[~flagged]
    if segmenter is not None:
        made = segmenter(pos[at], v[at], lo[at], hi[at])
        starts = at[[m[0] for m in made]] if made else np.empty(0, np.int64)
        a = np.array([np.float32(m[1]) for m in made], np.float64)
        b = np.array([rounder(m[2], 0) for m in made], np.float64)
        marked = np.empty(0, np.int64)
    else:
        segs, out = grow_segments(pos[at].tolist(), lo[at].tolist(), hi[at].tolist(), first[at].tolist(), min_len, rounder, skip, tail, revise)
        starts = at[[s for s, _ in segs]] if segs else np.empty(0, np.int64)
        a, b = first[starts], np.array([m for _, m in segs], np.float64)
        marked = at[sorted(out)] if out else np.empty(0, np.int64)
    begin = pos[starts]
    lead = len(starts) == 0 or begin[0] > pos[0]
    if lead:  # points before the first segment hang on a flat one
        value = first[0] if finite[0] and np.isfinite(first[0]) else 0.0
        begin, a, b = np.concatenate([[pos[0]], begin]), np.concatenate([[value], a]), np.concatenate([[0.0], b])
    ends = np.concatenate([begin[1:], [pos[-1] + 1]])
    of = np.searchsorted(begin, pos, side="right") - 1
    f = a[of] + b[of] * (pos - begin[of])
    normal = usable & (f >= lo) & (f <= hi)
    normal[marked] = False
    if lead:
        normal[pos < (begin[1] if len(begin) > 1 else pos[-1] + 1)] = False
    if detector is not None:
        normal[np.setdiff1d(np.flatnonzero(usable), at)] = False
    o = np.flatnonzero(~normal)
    q, ok = bound.quantize(v[o], f[o])
    ok &= finite[o]
    segments = {"pos": begin, "n": ends - begin, "a": a, "b": b, "lead": np.array([lead and i == 0 for i in range(len(begin))], bool)}
    outliers = {"pos": pos[o], "seg_pos": begin[of[o]], "a": a[of[o]], "b": b[of[o]], "q": q, "ok": ok, "raw": v[o]}
    return segments, outliers
