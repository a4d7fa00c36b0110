"""Queries as values, the engines that answer them, and a small SQL front end."""

from __future__ import annotations

import re
from dataclasses import dataclass, replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound
from ..operators import query as dual
from ..operators.codec import Store, compress, decompress
from ..sources.series import SeriesSpec
from .predicate import And, Cmp, Not, Or, Predicate


@dataclass(frozen=True)
class Query:
    """select values, or aggregates by tags and buckets, of positions in a range with tag and value conditions."""

    select: tuple[str, ...] = ()
    aggs: tuple[tuple[str, str], ...] = ()
    between: tuple[int, int] | None = None
    tags: str | None = None  # a condition on tag columns, as SQL
    where: Predicate | None = None
    by: tuple[str, ...] = ()
    bucket: int | None = None
    limit: int | None = None
    last: bool = False
    style: str = "default"

    def columns(self) -> list[str]:
        more = self.where.columns() if self.where is not None else []
        return list(dict.fromkeys([*self.select, *[c for _, c in self.aggs], *more]))


class RawEngine:
    """Scans the rows as they are."""

    def __init__(self, rows: DataFrame, tags: tuple[str, ...]):
        self.rows, self.tags = rows, tags

    def run(self, q: Query) -> DataFrame:
        d = self.rows
        if q.between:
            d = d.where(F.col("pos").between(*q.between))
        if q.tags:
            d = d.where(q.tags)
        if q.where is not None:
            d = d.where(q.where.value(F.col))
        by = list(q.by)
        if q.bucket:
            d, by = d.withColumn("bucket", F.expr(f"pos div {q.bucket}")), [*by, "bucket"]
        if q.aggs:
            make = {"sum": F.sum, "avg": F.avg, "min": F.min, "max": F.max, "count": lambda c: F.count(c).cast("double")}
            return d.groupBy(*by).agg(*[make[fn](c).alias(f"{fn}_{c}") for fn, c in q.aggs])
        if q.last:
            return d.groupBy(*self.tags).agg(F.max_by(F.struct("pos", *q.select), "pos").alias("r")).select(*self.tags, "r.*")
        d = d.select(*self.tags, "pos", *q.select)
        return d.orderBy(*self.tags, "pos").limit(q.limit) if q.limit else d


class DualEngine:
    """Answers on segments and outliers; points are made only for values that are selected."""

    def __init__(self, store: Store):
        self.store, self.tags = store, store.tags

    def _rows(self, q: Query, between=None) -> DataFrame:
        cols = q.columns()
        woven = dual.weave(self.store, cols, between or q.between, F.expr(q.tags) if q.tags else None)
        return dual.by_bucket(woven, q.bucket) if q.bucket else woven

    def run(self, q: Query) -> DataFrame:
        if q.last:
            return dual.latest(self.store, list(q.select), F.expr(q.tags) if q.tags else None)
        if q.limit:
            return self._limited(q)
        cols = q.columns()
        rows = self._rows(q)
        by = [*q.by, *(["bucket"] if q.bucket else [])]
        if not q.aggs:
            return dual.output(dual.filtered(self.store, rows, cols, q.where), self.tags, list(q.select))
        parts = []
        for fn, c in q.aggs:
            f = dual.filtered(self.store, rows, cols, q.where, q.style, c)
            a = dual.aggregate(self.store, f, fn, c, by, q.style)
            parts.append(a.select(*by, *[F.col(x).alias(f"{fn}_{c}" if x == "value" else f"{fn}_{c}_{x}") for x in a.columns if x not in by]))
        return reduce(lambda x, y: x.join(y, by) if by else x.crossJoin(y), parts)

    def _limited(self, q: Query) -> DataFrame:
        """Positions are taken in growing windows until enough rows satisfy the query: the first window is sized as
        if every segment had its least length."""
        top = self.store.segments.where(F.col("col").isin(q.columns()))
        span = top.agg(F.min("pos"), F.max(F.col("pos") + F.col("n"))).first()
        if span[0] is None:
            return self.run(replace(q, limit=None)).limit(q.limit)
        lo, hi = (q.between or (span[0], span[1] - 1))
        if not self.tags:
            width = max(q.limit, self.store.min_seg_len)
            while True:
                end = min(hi, lo + width - 1)
                got = self.run(replace(q, limit=None, between=(lo, end))).orderBy("pos").limit(q.limit)
                if end >= hi or got.count() >= q.limit:
                    return got
                width *= 4
        return self.run(replace(q, limit=None, between=(lo, hi))).orderBy(*self.tags, "pos").limit(q.limit)


class ReconstructEngine(RawEngine):
    """Decompresses everything, then scans."""

    def __init__(self, store: Store, cols: tuple[str, ...]):
        d = decompress(store)
        wide = d.groupBy(*store.tags, "pos").pivot("col", list(cols)).agg(F.first("v"))
        super().__init__(wide, store.tags)


class ModelEngine:
    """Lossy segments without outliers (a miss starts a new segment).  Aggregates without a value filter are
    closed forms; with one, points are made first, or, if ``pure``, the query is refused."""

    def __init__(self, df: DataFrame, spec: SeriesSpec, bound: ErrorBound | None = None, pure: bool = False):
        self.store = compress(df, spec, bound, min_seg_len=1, skip=False)
        self.spec, self.pure = spec, pure

    def run(self, q: Query) -> DataFrame:
        if q.where is not None:
            if self.pure:
                raise ValueError("models alone cannot answer a value condition")
            return ReconstructEngine(self.store, self.spec.values).run(q)
        return DualEngine(self.store).run(q)


class SampleEngine(RawEngine):
    """A share of the rows, with sums and counts scaled up."""

    def __init__(self, rows: DataFrame, tags: tuple[str, ...], share: float = 0.1, seed: int = 1):
        super().__init__(rows.sample(share, seed=seed), tags)
        self.share = share

    def run(self, q: Query) -> DataFrame:
        got = super().run(q)
        for fn, c in q.aggs:
            if fn in ("sum", "count"):
                got = got.withColumn(f"{fn}_{c}", F.col(f"{fn}_{c}") / self.share)
        return got


# SQL ---------------------------------------------------------------------------------------------

_AGG = re.compile(r"(sum|avg|min|max|count)\s*\(\s*(\w+)\s*\)$", re.I)


def _condition(text: str) -> Predicate:
    tokens = re.findall(r"\(|\)|>=|<=|=|>|<|[A-Za-z_]\w*|[-+]?[0-9]*\.?[0-9]+(?:[eE][-+]?[0-9]+)?", text)
    at = 0

    def peek():
        return tokens[at].lower() if at < len(tokens) else ""

    def take():
        nonlocal at
        at += 1
        return tokens[at - 1]

    def factor():
        if peek() == "not":
            take()
            return Not(factor())
        if peek() == "(":
            take()
            p = disjunction()
            take()
            return p
        return Cmp(take(), take(), float(take()))

    def conjunction():
        p = factor()
        while peek() == "and":
            take()
            p = And(p, factor())
        return p

    def disjunction():
        p = conjunction()
        while peek() == "or":
            take()
            p = Or(p, conjunction())
        return p

    p = disjunction()
    if at != len(tokens):
        raise ValueError(f"cannot read the condition: {text}")
    return p


def parse(text: str, tags: tuple[str, ...]) -> Query:
    """select ... from data [where time between a and b [and tag = 'x']... [and value conditions]] [group by tags|bucket(n)] [limit n]."""
    m = re.fullmatch(r"\s*select\s+(.*?)\s+from\s+data(?:\s+where\s+(.*?))?(?:\s+group\s+by\s+(.*?))?(?:\s+limit\s+(\d+))?\s*;?\s*", text, re.I | re.S)
    if not m:
        raise ValueError("not a query of the forms understood")
    items, cond, group, limit = m.groups()
    select, aggs = [], []
    for item in (x.strip() for x in items.split(",")):
        a = _AGG.match(item)
        aggs.append((a[1].lower(), a[2])) if a else select.append(item)
    q = Query(select=tuple(x for x in select if x not in tags and x != "time"), aggs=tuple(aggs), limit=int(limit) if limit else None)
    cond = cond or ""
    b = re.search(r"time\s+between\s+(-?\d+)\s+and\s+(-?\d+)", cond, re.I) or re.search(r"time\s*=\s*(-?\d+)()", cond, re.I)
    if re.search(r"time\s*=\s*max\s*\(\s*time\s*\)", cond, re.I):
        q, cond = replace(q, last=True), re.sub(r"time\s*=\s*max\s*\(\s*time\s*\)", "", cond, flags=re.I)
    elif b:
        q, cond = replace(q, between=(int(b[1]), int(b[2] or b[1]))), cond.replace(b[0], "")
    on = []
    for tag in tags:
        for found in re.findall(rf"\b{tag}\s*=\s*(?:'[^']*'|-?\d+)", cond, re.I):
            on.append(found)
            cond = cond.replace(found, "")
    cond = re.sub(r"^\s*(and\s+)+|(\s+and)+\s*$", "", re.sub(r"(\band\s+)+(?=and\b)", "", " ".join(cond.split()), flags=re.I), flags=re.I).strip()
    if on:
        q = replace(q, tags=" AND ".join(on))
    if cond:
        q = replace(q, where=_condition(cond))
    for g in (x.strip() for x in (group or "").split(",") if x.strip()):
        w = re.fullmatch(r"bucket\s*\(\s*(\d+)\s*\)", g, re.I)
        q = replace(q, bucket=int(w[1])) if w else replace(q, by=(*q.by, g))
    return q


class SegSession:
    """Insert and query, as one object over a store."""

    def __init__(self, spark: SparkSession, store: Store | None = None):
        self.spark, self.store = spark, store

    def insert(self, df: DataFrame, spec: SeriesSpec, bound: ErrorBound | None = None, **how) -> SegSession:
        self.store = compress(df, spec, bound, **how)
        return self

    def query(self, q: Query, style: str | None = None) -> DataFrame:
        return DualEngine(self.store).run(replace(q, style=style) if style else q)

    def sql(self, text: str, style: str = "default") -> DataFrame:
        return self.query(parse(text, self.store.tags), style)
