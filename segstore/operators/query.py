"""Dual-mode operators: scan and weave, filter, aggregate, output.

A woven row is a run of positions [s, e) of one (tags, chunk) with one line for each column (m_<col>: p0, a, b) and the
array ``outs`` of positions in it that are outliers in some column: pos, and for each column its value v_<col> and whether
this is the stored value itself (x_<col>).  A filter adds ``parts`` (runs that satisfy it as a whole) and gives each
outlier its chance ``p``, ``y`` and ``c`` (whether it can satisfy the filter, and whether it surely does: a chance of 0 or 1
proves neither, as equality shows) and ``r``, whether its position lies in such a part and has to be taken out of it.  Nothing
is expanded to points before the output operator; everything is built-in expressions, with one exchange in the weave.
"""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.settings import small_broadcasts
from ..plans.predicate import Predicate, Range, crossings
from .codec import Store, line

STYLES = ("default", "E", "EB", "EBS")


def scan(store: Store, cols: list[str], between: tuple[int, int] | None = None, tags: Column | None = None) -> tuple[DataFrame, DataFrame]:
    """Segments and outliers of the columns that may meet the range of positions."""
    seg, out = store.segments.where(F.col("col").isin(cols)), store.outliers.where(F.col("col").isin(cols))
    if tags is not None:
        seg, out = seg.where(tags), out.where(tags)
    if between is not None:
        lo, hi = between
        # a segment starts at most its chunk's length before the range; the chunk number prunes, the start cuts
        chunks = F.col("chunk").between(lo // store.chunk_len, hi // store.chunk_len)
        seg = seg.where(chunks & (F.col("pos") <= hi) & (F.col("pos") + F.col("n") > lo))
        out = out.where(chunks & F.col("pos").between(lo, hi))
    return seg, out


def padded(store: Store, between: tuple[int, int], max_seg_len: int) -> DataFrame:
    """Segments retrieved by start position alone, with the longest length as padding on both sides."""
    lo, hi = between
    return store.segments.where(F.col("pos").between(lo - max_seg_len, hi + max_seg_len))


def weave(store: Store, cols: list[str], between: tuple[int, int] | None = None, tags: Column | None = None) -> DataFrame:
    """Segments and outliers of several columns aligned on common split points."""
    seg, out = scan(store, cols, between, tags)
    keys = [*store.tags, "chunk"]
    one = seg.select(*keys, "pos", F.lit(0).alias("o"), (F.col("pos") + F.col("n")).alias("end"), *[F.when(F.col("col") == c, F.struct(F.col("pos").alias("p0"), "a", "b")).alias(f"m_{c}") for c in cols])
    two = out.select(*keys, "pos", F.lit(1).alias("o"), *[F.when(F.col("col") == c, F.struct("q", "raw")).alias(f"o_{c}") for c in cols])
    rows = one.unionByName(two, allowMissingColumns=True).repartition(*keys)
    at = rows.groupBy(*keys, "pos", "o").agg(F.max("end").alias("end"), *[F.first(f"{k}_{c}", True).alias(f"{k}_{c}") for c in cols for k in ("m", "o")])
    w = Window.partitionBy(*keys).orderBy("pos", "o").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    whole = Window.partitionBy(*keys)
    # a column's end: where its last segment ends; the run ends with the first column that ends
    ends = F.least(*[F.max(F.when(F.col(f"m_{c}").isNotNull(), F.col("end"))).over(whole) for c in cols]) if len(cols) > 1 else F.max("end").over(whole)
    cur = at.select(*keys, "pos", "o", ends.alias("stop"), F.last(F.when(F.col("o") == 0, F.col("pos")), True).over(w).alias("s"), *[F.last(f"m_{c}", True).over(w).alias(f"m_{c}") for c in cols], *[f"o_{c}" for c in cols])
    fields = [F.col("pos")]
    for c in cols:
        f = line(F.col(f"m_{c}.a"), F.col(f"m_{c}.b"), F.col("pos") - F.col(f"m_{c}.p0"))
        own = F.coalesce(F.col(f"o_{c}.raw"), store.bound_of(c).dequantize_column(F.col(f"o_{c}.q"), f))
        fields += [F.when(F.col(f"o_{c}").isNull(), f).otherwise(own).alias(f"v_{c}"), F.coalesce(F.col(f"o_{c}.raw").isNotNull(), F.lit(False)).alias(f"x_{c}")]
    cur = cur.where(F.col("s").isNotNull())
    runs = cur.groupBy(*keys, "s").agg(F.max("stop").alias("stop"), *[F.first(f"m_{c}", True).alias(f"m_{c}") for c in cols], F.array_sort(F.collect_list(F.when(F.col("o") == 1, F.struct(*fields)))).alias("outs"))
    nxt = F.lead("s").over(Window.partitionBy(*keys).orderBy("s"))
    runs = runs.withColumn("e", F.coalesce(nxt, F.col("stop"))).drop("stop")
    for c in cols:
        runs = runs.where(F.col(f"m_{c}").isNotNull())
    if between is not None:
        lo, hi = between
        runs = runs.withColumn("s", F.greatest("s", F.lit(lo))).withColumn("e", F.least("e", F.lit(hi + 1)))
    return runs.where("s < e")


def by_bucket(woven: DataFrame, width: int, name: str = "bucket") -> DataFrame:
    """Runs cut at multiples of ``width``; each piece carries its bucket's number and its own outliers."""
    each = woven.withColumn(name, F.explode(F.sequence(F.expr(f"s div {width}"), F.expr(f"(e - 1) div {width}"))))
    s, e = F.greatest(F.col("s"), F.col(name) * width), F.least(F.col("e"), (F.col(name) + 1) * width)
    each = each.withColumn("s", s).withColumn("e", e)
    return each.withColumn("outs", F.filter("outs", lambda u: (u["pos"] >= F.col("s")) & (u["pos"] < F.col("e"))))


def _at(col: str, pos: Column) -> Column:
    m = F.col(f"m_{col}")
    return line(m["a"], m["b"], pos - m["p0"])


def _range_at(store: Store, pos: Column):
    def get(col: str) -> Range:
        lo, hi = store.bound_of(col).range_columns(_at(col, pos))
        return Range(lo, hi)

    return get


def _range_of(store: Store, u: Column):
    def get(col: str) -> Range:
        v, x = u[f"v_{col}"], u[f"x_{col}"]
        lo, hi = store.bound_of(col).range_columns(v)
        return Range(F.when(x, v).otherwise(lo), F.when(x, v).otherwise(hi))

    return get


def filtered(store: Store, woven: DataFrame, cols: list[str], pred: Predicate | None, style: str = "default", agg_col: str | None = None) -> DataFrame:
    """Adds ``parts`` and gives the outliers p and r; rows that can contribute nothing are dropped."""
    detailed = style != "default"
    extra = (agg_col,) if agg_col and detailed and store.bound_of(agg_col).kind == "rel" else ()
    s, e = F.col("s"), F.col("e")
    every = lambda u: u.withField("p", F.lit(1.0)).withField("y", F.lit(True)).withField("c", F.lit(True)).withField("r", F.lit(True))
    if pred is None and not extra:
        whole = woven.withColumn("parts", F.array(F.struct(s.alias("ps"), (e - s).alias("pn"))))
        return whole.withColumn("outs", F.transform("outs", every))
    cuts = crossings(pred, lambda c: F.col(f"m_{c}"), store.bound_of, s, e, detailed, extra)
    cut = woven.withColumn("cuts", F.array_sort(F.array_distinct(F.concat(F.array(s, e), cuts))))
    cut = cut.withColumn("pieces", F.transform(F.sequence(F.lit(1), F.size("cuts") - 1), lambda i: F.struct(F.get("cuts", i - 1).alias("ps"), (F.get("cuts", i) - F.get("cuts", i - 1)).alias("pn"))))
    if pred is None:
        return cut.withColumn("parts", F.col("pieces")).withColumn("outs", F.transform("outs", every)).drop("cuts", "pieces")
    if not detailed:
        out = cut.withColumn("parts", F.filter("pieces", lambda p: pred.value(lambda c: _at(c, p["ps"]))))
        holds = lambda u: F.coalesce(pred.value(lambda c: u[f"v_{c}"]), F.lit(False))
        tell = lambda u: u.withField("p", holds(u).cast("double")).withField("y", holds(u)).withField("c", holds(u)).withField("r", pred.value(lambda c: _at(c, u["pos"])))
        out = out.withColumn("outs", F.transform("outs", tell))
    else:
        true = lambda pos: pred.sure(_range_at(store, pos))[0]
        false = lambda pos: pred.sure(_range_at(store, pos))[1]
        out = cut.withColumn("parts", F.filter("pieces", lambda p: true(p["ps"])))
        unknown = F.filter("pieces", lambda p: ~true(p["ps"]) & ~false(p["ps"]))
        points = F.flatten(F.transform(unknown, lambda p: F.sequence(p["ps"], p["ps"] + p["pn"] - 1)))
        points = F.array_except(points, F.transform("outs", lambda u: u["pos"]))
        fresh = lambda j: F.struct(j.alias("pos"), *[x for c in cols for x in (_at(c, j).alias(f"v_{c}"), F.lit(False).alias(f"x_{c}"))])
        out = out.withColumn("more", F.transform(points, fresh))
        surely = lambda u, i: F.coalesce(pred.sure(_range_of(store, u))[i], F.lit(False))
        mark = lambda r: lambda u: u.withField("p", pred.chance(_range_of(store, u))).withField("y", ~surely(u, 1)).withField("c", surely(u, 0)).withField("r", r(u))
        out = out.withColumn("outs", F.concat(F.transform("outs", mark(lambda u: true(u["pos"]))), F.transform("more", mark(lambda u: F.lit(False))))).drop("more")
    out = out.withColumn("outs", F.filter("outs", lambda u: u["y"] | u["r"]))
    return out.where((F.size("parts") > 0) | (F.size("outs") > 0)).drop("cuts", "pieces")


def _sum_over(array: str, f) -> Column:
    return F.aggregate(array, F.lit(0.0), lambda acc, x: acc + f(x).cast("double"))


def _line_sums(col: str):
    """Sum and sum of squares of the line over a part."""
    m = F.col(f"m_{col}")
    u = lambda p: _at(col, p["ps"])
    n = lambda p: p["pn"].cast("double")
    one = lambda p: n(p) * u(p) + m["b"] * (n(p) * (n(p) - 1) / 2)
    two = lambda p: n(p) * u(p) * u(p) + u(p) * m["b"] * n(p) * (n(p) - 1) + m["b"] * m["b"] * ((n(p) - 1) * n(p) * (2 * n(p) - 1) / 6)
    return one, two


@dataclass(frozen=True)
class Agg:
    fn: str
    col: str
    name: str


def contributions(store: Store, rows: DataFrame, col: str, style: str = "default", bounds: str = "tight") -> DataFrame:
    """Per woven row: sum_, cnt_ and, for detailed styles, e_, var_, ub_, lb_, cub_, clb_, cvar_ of one column."""
    bound = store.bound_of(col)
    one, two = _line_sums(col)
    taken = F.filter("outs", lambda u: u["r"])
    rows = rows.withColumn("_taken", taken)
    n_seg = _sum_over("parts", lambda p: p["pn"]) - F.size("_taken")
    f_seg = _sum_over("parts", one) - _sum_over("_taken", lambda u: _at(col, u["pos"]))
    v = lambda u: u[f"v_{col}"]
    out = rows.withColumn("sum_", f_seg + _sum_over("outs", lambda u: F.when(u["p"] > 0, u["p"] * v(u)).otherwise(0.0)))
    out = out.withColumn("cnt_", n_seg + _sum_over("outs", lambda u: u["p"]))
    if style == "default":
        return out.drop("_taken")
    get = lambda u: _range_of(store, u)(col)
    exact = lambda u: u[f"x_{col}"]
    mean = lambda u: F.when(exact(u), v(u)).otherwise(bound.moments(v(u))[0])
    var = lambda u: F.when(exact(u), 0.0).otherwise(bound.moments(v(u))[1])
    out = out.withColumn("e_", bound.kappa * f_seg + _sum_over("outs", lambda u: u["p"] * mean(u)))
    if bound.kind == "abs":
        spread = (bound.eps**2 / 3) * n_seg
        up = lambda x: x + bound.eps
        down = lambda x: x - bound.eps
        hi_seg, lo_seg = f_seg + bound.eps * n_seg, f_seg - bound.eps * n_seg
        wide = _sum_over("parts", lambda p: p["pn"]) * bound.eps
        p_hi, p_lo = f_seg + wide, f_seg - wide
    else:
        spread = (bound.gamma**2 / 12) * (_sum_over("parts", two) - _sum_over("_taken", lambda u: _at(col, u["pos"]) * _at(col, u["pos"])))
        grow, shrink = 1 + bound.eps, 1 / (1 + bound.eps)
        up = lambda f, first: F.when(first >= 0, f * grow).otherwise(f * shrink)
        down = lambda f, first: F.when(first >= 0, f * shrink).otherwise(f * grow)
        at = lambda u: _at(col, u["pos"])
        hi_seg = _sum_over("parts", lambda p: up(one(p), one(p))) - _sum_over("_taken", lambda u: up(at(u), at(u)))
        lo_seg = _sum_over("parts", lambda p: down(one(p), one(p))) - _sum_over("_taken", lambda u: down(at(u), at(u)))
        p_hi, p_lo = hi_seg, lo_seg
    if bounds == "tight":
        ub = hi_seg + _sum_over("outs", lambda u: F.when(u["c"], get(u).hi).when(u["y"], F.greatest(get(u).hi, F.lit(0.0))).otherwise(0.0))
        lb = lo_seg + _sum_over("outs", lambda u: F.when(u["c"], get(u).lo).when(u["y"], F.least(get(u).lo, F.lit(0.0))).otherwise(0.0))
    else:  # as printed: bounds of outliers cut at zero, all positions of a part widened
        ub = p_hi + _sum_over("outs", lambda u: F.when(u["y"], F.greatest(get(u).hi, F.lit(0.0))).otherwise(0.0))
        lb = p_lo + _sum_over("outs", lambda u: F.when(u["y"], F.least(get(u).lo, F.lit(0.0))).otherwise(0.0))
    out = out.withColumns({"ub_": ub, "lb_": lb, "var_": spread + _sum_over("outs", lambda u: u["p"] * (1 - u["p"]) * mean(u) * mean(u) + u["p"] * var(u))})
    out = out.withColumn("cvar_", _sum_over("outs", lambda u: u["p"] * (1 - u["p"])))
    out = out.withColumn("cub_", n_seg + _sum_over("outs", lambda u: F.when(u["y"], 1.0).otherwise(0.0)))
    out = out.withColumn("clb_", n_seg + _sum_over("outs", lambda u: F.when(u["c"], 1.0).otherwise(0.0)))
    # the certain part, for averages
    out = out.withColumn("sure_hi_", hi_seg + _sum_over("outs", lambda u: F.when(u["c"], get(u).hi).otherwise(0.0)))
    out = out.withColumn("sure_lo_", lo_seg + _sum_over("outs", lambda u: F.when(u["c"], get(u).lo).otherwise(0.0)))
    out = out.withColumn("sure_e_", bound.kappa * f_seg + _sum_over("outs", lambda u: F.when(u["c"], mean(u)).otherwise(0.0)))
    open_ = F.transform(F.filter("outs", lambda u: u["y"] & ~u["c"]), lambda u: F.struct(u["pos"].alias("pos"), u["p"].alias("p"), get(u).lo.alias("lo"), get(u).hi.alias("hi")))
    return out.withColumn("open_", open_).drop("_taken")


def aggregate(store: Store, rows: DataFrame, fn: str, col: str, by: list[str], style: str = "default", bounds: str = "tight", trials: int = 200, seed: int = 0) -> DataFrame:
    """(by, value) in default style; (by, value, e[, lb, ub[, std]]) in the detailed ones.  Groups without a row
    that can count are left out."""
    if fn in ("min", "max"):
        return _extreme(store, rows, fn, col, by, style)
    c = contributions(store, rows, col, style, bounds)
    if style == "default":
        g = c.groupBy(*by).agg(F.sum("sum_").alias("s"), F.sum("cnt_").alias("c")).where("c > 0")
        value = {"sum": F.col("s"), "count": F.col("c"), "avg": F.col("s") / F.col("c")}[fn]
        return g.select(*by, value.alias("value"))
    c = c.withColumn("_n", F.lit(1))
    sums = ["sum_", "cnt_", "e_", "ub_", "lb_", "var_", "cvar_", "cub_", "clb_", "sure_hi_", "sure_lo_", "sure_e_"]
    g = c.groupBy(*by).agg(*[F.sum(x).alias(x) for x in sums]).where("cub_ > 0")
    if fn == "sum":
        out = g.select(*by, F.col("sum_").alias("value"), F.col("e_").alias("e"), F.col("lb_").alias("lb"), F.col("ub_").alias("ub"), F.sqrt("var_").alias("std"))
    elif fn == "count":
        out = g.select(*by, F.col("cnt_").alias("value"), F.col("cnt_").alias("e"), F.col("clb_").alias("lb"), F.col("cub_").alias("ub"), F.sqrt("cvar_").alias("std"))
    else:
        out = _average(store, c, g, by, trials, seed, store.bound_of(col))
    keep = {"E": ["e"], "EB": ["e", "lb", "ub"], "EBS": ["e", "lb", "ub", "std"]}[style]
    return out.select(*by, "value", *keep)


def _average(store: Store, c: DataFrame, g: DataFrame, by: list[str], trials: int, seed: int, bound) -> DataFrame:
    """Greedy bounds as the best of all prefixes of a running sum; mean and deviation by simulation."""
    del store
    small_broadcasts(c.sparkSession)  # a row for each group, joined many times: the driver would build several such tables at once
    key = by or ["_all"]
    if not by:
        c, g = c.withColumn("_all", F.lit(0)), g.withColumn("_all", F.lit(0))
    sure = g.select(*key, "sure_hi_", "sure_lo_", "sure_e_", "clb_", "sum_", "cnt_", "var_")
    open_ = c.select(*key, "chunk", F.inline("open_"))
    up = Window.partitionBy(*key).orderBy(F.desc("hi"), "chunk", "pos").rowsBetween(Window.unboundedPreceding, 0)
    down = Window.partitionBy(*key).orderBy("lo", "chunk", "pos").rowsBetween(Window.unboundedPreceding, 0)
    j = open_.join(sure, key)
    # only values beyond the certain average can move a bound
    n = F.col("clb_")
    high = j.where((n == 0) | (F.col("hi") > F.col("sure_hi_") / n)).select(*key, ((F.col("sure_hi_") + F.sum("hi").over(up)) / (n + F.count("hi").over(up))).alias("x"))
    low = j.where((n == 0) | (F.col("lo") < F.col("sure_lo_") / n)).select(*key, ((F.col("sure_lo_") + F.sum("lo").over(down)) / (n + F.count("lo").over(down))).alias("x"))
    tops, lows = high.groupBy(*key).agg(F.max("x").alias("hx")), low.groupBy(*key).agg(F.min("x").alias("lx"))
    u = lambda k: (F.pmod(F.xxhash64(*key, "chunk", "pos", "t", F.lit(seed * 2 + k)), F.lit(1 << 30)).cast("double") + 0.5) / float(1 << 30)
    each = open_.withColumn("t", F.explode(F.sequence(F.lit(1), F.lit(trials))))
    there = u(0) < F.col("p")
    drawn = each.where(there).groupBy(*key, "t").agg(F.sum(F.col("lo") + u(1) * (F.col("hi") - F.col("lo"))).alias("ds"), F.count(F.lit(1)).alias("dc"))
    base = sure.withColumn("t", F.explode(F.sequence(F.lit(1), F.lit(trials))))
    trial = base.join(drawn, [*key, "t"], "left").select(*key, F.try_divide(F.col("sure_e_") + F.coalesce("ds", F.lit(0.0)), F.col("clb_") + F.coalesce("dc", F.lit(0))).alias("avg"))
    sim = trial.groupBy(*key).agg(F.avg("avg").alias("me"), F.var_pop("avg").alias("mv"))
    out = sure.join(tops, key, "left").join(lows, key, "left").join(sim, key, "left")
    noise = F.col("var_") / F.greatest(F.col("cnt_") * F.col("cnt_"), F.lit(1.0)) if bound else F.lit(0.0)
    hi = F.when(n > 0, F.greatest(F.col("sure_hi_") / n, F.coalesce("hx", F.col("sure_hi_") / n))).otherwise(F.col("hx"))
    lo = F.when(n > 0, F.least(F.col("sure_lo_") / n, F.coalesce("lx", F.col("sure_lo_") / n))).otherwise(F.col("lx"))
    done = out.select(*key, F.try_divide(F.col("sum_"), F.col("cnt_")).alias("value"), F.col("me").alias("e"), lo.alias("lb"), hi.alias("ub"), F.sqrt(F.col("mv") + noise).alias("std"))
    return done if by else done.drop("_all")


def _extreme(store: Store, rows: DataFrame, fn: str, col: str, by: list[str], style: str = "default") -> DataFrame:
    """Ends of the parts, moved inward past outlier positions; and the outliers' own values.

    Detailed styles: the far bound is the farthest that any possible value can reach, the near bound what some certain value
    reaches at least; where no value is certain, what the least of the possible ones reaches.  Deviation as of a uniform number."""
    m, bound, top = F.col(f"m_{col}"), store.bound_of(col), fn == "max"
    spots = F.transform(F.filter("outs", lambda u: u["r"]), lambda u: u["pos"])
    rows = rows.withColumn("_spots", spots)
    upward = (m["b"] >= 0) if top else (m["b"] < 0)

    def end(p):
        last = p["ps"] + p["pn"] - 1
        k = F.size("_spots")
        back = F.sequence(last, F.greatest(p["ps"], last - k), F.lit(-1).cast("bigint"))
        ahead = F.sequence(p["ps"], F.least(last, p["ps"] + k), F.lit(1).cast("bigint"))
        free = F.get(F.array_except(F.when(upward, back).otherwise(ahead), F.col("_spots")), F.lit(0))
        return _at(col, free)

    pick, far, near = (F.array_max, F.max, F.min) if top else (F.array_min, F.min, F.max)
    there = lambda a: F.filter(a, lambda x: x.isNotNull())
    lines = there(F.transform("parts", end))
    of = lambda flag, f: there(F.transform(F.filter("outs", flag), f))
    best = pick(F.concat(lines, of(lambda u: u["p"] > 0, lambda u: u[f"v_{col}"])))
    if style == "default":
        g = rows.select(*by, best.alias("x")).groupBy(*by).agg(far("x").alias("value"))
        return g.where("value is not null")
    # ends of ranges: 0 is what a value can reach away from the extreme, 1 towards it
    side = lambda v: bound.range_columns(v) if top else bound.range_columns(v)[::-1]
    ends = lambda u: (lambda g: (g.lo, g.hi) if top else (g.hi, g.lo))(_range_of(store, u)(col))
    line_best = pick(lines)
    g = rows.select(
        *by, best.alias("x"), pick(there(F.concat(F.array(side(line_best)[1]), of(lambda u: u["y"], lambda u: ends(u)[1])))).alias("f"),
        pick(there(F.concat(F.array(side(line_best)[0]), of(lambda u: u["c"], lambda u: ends(u)[0])))).alias("n"),
        (F.array_min if top else F.array_max)(of(lambda u: u["y"], lambda u: ends(u)[0])).alias("w"),
    )
    g = g.groupBy(*by).agg(far("x").alias("x"), far("f").alias("f"), F.coalesce(far("n"), near("w")).alias("n")).where("f is not null")
    lb, ub = (F.col("n"), F.col("f")) if top else (F.col("f"), F.col("n"))
    value = F.coalesce("x", "n")
    shown = {"value": value, "e": F.greatest(F.least(value, ub), lb), "lb": lb, "ub": ub, "std": (ub - lb) / (12**0.5)}
    return g.select(*by, *[shown[c].alias(c) for c in ["value", *{"E": ["e"], "EB": ["e", "lb", "ub"], "EBS": ["e", "lb", "ub", "std"]}[style]]])


def output(rows: DataFrame, tags: tuple[str, ...], cols: list[str]) -> DataFrame:
    """(tags, pos, cols): the points of the parts from their lines, and the outliers that may satisfy the filter."""
    spots = F.transform("outs", lambda u: u["pos"])
    positions = F.flatten(F.transform("parts", lambda p: F.sequence(p["ps"], p["ps"] + p["pn"] - 1)))
    models = [F.col(f"m_{c}") for c in cols]
    normal = rows.select(*tags, *models, F.explode(F.array_except(positions, spots)).alias("pos"))
    normal = normal.select(*tags, "pos", *[_at(c, F.col("pos")).alias(c) for c in cols])
    special = rows.select(*tags, F.explode(F.filter("outs", lambda u: u["p"] > 0)).alias("u")).select(*tags, F.col("u.pos").alias("pos"), *[F.col(f"u.v_{c}").alias(c) for c in cols])
    return normal.unionByName(special)


def latest(store: Store, cols: list[str], tags: Column | None = None) -> DataFrame:
    """(tags, pos, cols) at the last position of each series.  The last chunk of each is found from the small columns first; segments
    and outliers of other chunks are not read out.  Null tags are series like others."""
    ends = store.segments if tags is None else store.segments.where(tags)
    last = ends.where(F.col("col").isin(cols)).groupBy(*store.tags).agg((F.max(F.col("pos") + F.col("n")) - 1).alias("_last"), F.max("chunk").alias("_chunk"))
    last = last.select(*[F.col(t).alias(f"_{t}") for t in store.tags], "_last", "_chunk")
    same = [F.col(t).eqNullSafe(F.col(f"_{t}")) for t in store.tags]
    parts = []
    for c in cols:
        seg, out = (d.where(F.col("col") == c) for d in (store.segments, store.outliers))
        mine = [*same, F.col("chunk") == F.col("_chunk")]
        top = seg.join(last, mine).groupBy(*store.tags, "_last").agg(F.max_by(F.struct("pos", "a", "b"), "pos").alias("m"))
        o = out.join(last, [*mine, F.col("pos") == F.col("_last")]).select(*[F.col(t).alias(f"_{t}") for t in store.tags], F.struct("pos", "seg_pos", "a", "b", "q", "raw").alias("o"))
        j = top.join(o, same, "left") if store.tags else top.join(o, F.lit(True), "left")  # one row of each
        f = line(F.col("m.a"), F.col("m.b"), F.col("_last") - F.col("m.pos"))
        g = line(F.col("o.a"), F.col("o.b"), F.col("o.pos") - F.col("o.seg_pos"))
        v = F.when(F.col("o").isNotNull(), F.coalesce(F.col("o.raw"), store.bound_of(c).dequantize_column(F.col("o.q"), g))).otherwise(f)
        parts.append(j.select(*store.tags, F.col("_last").alias("pos"), v.alias(c)))

    def beside(x: DataFrame, y: DataFrame) -> DataFrame:
        y = y.select(*[F.col(t).alias(f"_{t}") for t in [*store.tags, "pos"]], y.columns[-1])
        return x.join(y, [F.col(t).eqNullSafe(F.col(f"_{t}")) for t in [*store.tags, "pos"]]).drop(*[f"_{t}" for t in [*store.tags, "pos"]])

    return reduce(beside, parts)
