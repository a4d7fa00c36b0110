"""Query kinds of the experiments on the derived series: ten IoT kinds, four templates, six benchmark kinds."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound
from ..operators.codec import Store, compress
from ..sources.series import SPECS, SeriesSpec, interpolate_gaps, series, sql_of
from .predicate import Cmp
from .query import DualEngine, Query, RawEngine

#: Series on a full regular grid: holes are filled by straight lines.
GRIDS = {
    "ship_grid": SeriesSpec("ship_grid", ("l_returnflag", "l_linestatus"), ("qty", "price", "disc")),
    "hourly_grid": SeriesSpec("hourly_grid", ("event_type",), ("v",), "rel", 0.02),
}
ALL = {**SPECS, **GRIDS}


def grid_sql(name: str) -> str:
    """DuckDB text of a grid series."""
    spec, base = GRIDS[name], sql_of({"ship_grid": "ship_multi", "hourly_grid": "hourly"}[name], "duckdb")
    tags = ", ".join(spec.tags)
    ends = ", ".join(f"lead({c}) OVER w AS {c}_1" for c in spec.values)
    lines = ", ".join(f"CASE WHEN k = 0 THEN {c} ELSE {c} + ({c}_1 - {c}) * cast(k AS double) / cast(p1 - pos AS double) END AS {c}" for c in spec.values)
    return f"SELECT {tags}, pos + k AS pos, {lines} FROM (SELECT *, unnest(range(0, coalesce(p1 - pos, 1))) AS k FROM (SELECT *, lead(pos) OVER w AS p1, {ends} FROM ({base}) b WINDOW w AS (PARTITION BY {tags} ORDER BY pos)) n) g"


def duck(name: str) -> str:
    return grid_sql(name) if name in GRIDS else sql_of(name, "duckdb")


def rows_of(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name not in GRIDS:
        return series(spark, sf_dir, name)
    spec = GRIDS[name]
    base = series(spark, sf_dir, {"ship_grid": "ship_multi", "hourly_grid": "hourly"}[name])
    out = None
    for c in spec.values:
        one = interpolate_gaps(base, spec.tags, c)
        out = one if out is None else out.join(one, [*spec.tags, "pos"])
    return out


_STORES: dict[tuple, Store] = {}


def store_for(spark: SparkSession, sf_dir: str, name: str, **how) -> Store:
    """The compressed form of a series; made once for a session and folder."""
    key = (spark.sparkContext.applicationId, sf_dir, name, tuple(sorted(how.items())))
    if key not in _STORES:
        spec = ALL[name]
        eps = how.pop("eps", spec.eps)
        _STORES[key] = compress(rows_of(spark, sf_dir, name), spec, ErrorBound(spec.kind, eps), **how)
    return _STORES[key]


def raw(spark, sf_dir, name, q: Query) -> DataFrame:
    return RawEngine(rows_of(spark, sf_dir, name), ALL[name].tags).run(q)


def dual(spark, sf_dir, name, q: Query, **how) -> DataFrame:
    return DualEngine(store_for(spark, sf_dir, name, **how)).run(q)


#: (series, query) of the ten IoT kinds.
IOT = {
    "q1_point": ("ship_grid", Query(("qty", "price"), between=(10378, 10378), tags="l_returnflag = 'A' AND l_linestatus = 'O'")),
    "q2_range": ("event_ma", Query(("m64", "m256"), between=(2000, 4000))),
    "q3_limit": ("event_ma", Query(("m64",), limit=100)),
    "q4_range_filter": ("hourly_grid", Query(("v",), between=(473400, 473519), tags="event_type = 'view'", where=Cmp("v", ">", 55.0))),
    "q5_filter_limit": ("event_ma", Query(("m256",), between=(1000, 9000), where=Cmp("m64", ">", 52.0), limit=20)),
    "q6_agg_range": ("ship_grid", Query(aggs=(("avg", "price"), ("sum", "price")), between=(9862, 10226), by=("l_returnflag", "l_linestatus"))),
    "q7_agg_filter": ("ship_grid", Query(aggs=(("sum", "price"),), where=Cmp("qty", ">", 25.0), by=("l_returnflag", "l_linestatus"))),
    "q8_agg_range_filter": ("ship_grid", Query(aggs=(("sum", "price"),), between=(9862, 10226), where=Cmp("qty", ">", 25.0), by=("l_returnflag", "l_linestatus"))),
    "q9_latest": ("user_cum", Query(("v",), last=True)),
    "q10_time_bucket": ("event_ma", Query(aggs=(("avg", "m256"),), between=(1000, 8999), bucket=500)),
}
#: The four templates, each aggregate one query.
TEMPLATES = {
    "tq1": ("event_ma", Query(("m256",), between=(3000, 3999))),
    "tq2": ("event_ma", Query(("m256",), between=(3000, 5999), where=Cmp("m64", ">", 50.0))),
    "tq3_sum": ("ship_grid", Query(aggs=(("sum", "price"),), between=(9200, 10199), where=Cmp("qty", ">", 25.0), by=("l_returnflag", "l_linestatus"))),
    "tq3_avg": ("ship_grid", Query(aggs=(("avg", "price"),), between=(9200, 10199), where=Cmp("qty", ">", 25.0), by=("l_returnflag", "l_linestatus"))),
    "tq4_sum": ("event_ma", Query(aggs=(("sum", "m256"),), between=(1000, 8999), where=Cmp("m64", ">", 48.0) & Cmp("m1024", "<", 50.5))),
    "tq4_avg": ("event_ma", Query(aggs=(("avg", "m256"),), between=(1000, 8999), where=Cmp("m64", ">", 48.0) & Cmp("m1024", "<", 50.5))),
}


def gen_queries(template: int, spec: SeriesSpec, ranges: dict[str, tuple[float, float]], length: int, size: int, n: int, seed: int = 0) -> list[Query]:
    """``n`` random queries of a template: columns, range start, constants inside a column's range and comparisons at random."""
    rnd, out = random.Random(seed * 1000 + template), []
    for _ in range(n):
        cols = rnd.sample(list(spec.values), min(len(spec.values), {1: 1, 2: 2, 3: 2, 4: 3}[template]))
        start = rnd.randrange(max(1, length - size))
        conds = [Cmp(c, rnd.choice((">", "=", "<")), rnd.uniform(*ranges[c])) for c in cols[1:]]
        where = conds[0] if conds else None
        for c in conds[1:]:
            where = where & c
        if template <= 2:
            out.append(Query((cols[0],), between=(start, start + size - 1), where=where))
        else:
            out.append(Query(aggs=((rnd.choice(("sum", "avg")), cols[0]),), between=(start, start + size - 1), where=where, by=spec.tags))
    return out


# six benchmark kinds on the raw readings ----------------------------------------------------------

BENCH = {
    "host_max_8": "SELECT user_id, u // 86400000000 AS day, max(value) AS m FROM (SELECT user_id, epoch_us(ts) AS u, value FROM events) e WHERE user_id < 8 AND u < 1704067200000000 + 12 * 86400000000 GROUP BY 1, 2",
    "host_avg_all": "SELECT user_id, u // 86400000000 AS day, cast(cast(sum(cast(round(value * 100) AS bigint)) AS bigint) AS double) / cast(100 * count(*) AS double) AS m FROM (SELECT user_id, epoch_us(ts) AS u, value FROM events) e WHERE u < 1704067200000000 + 24 * 86400000000 GROUP BY 1, 2",
    "high_reading": "SELECT event_id, value FROM events WHERE user_id = 8 AND value > 150",
    "low_latest": "SELECT user_id, v FROM (SELECT user_id, arg_max(value, event_id) AS v FROM events GROUP BY user_id) t WHERE v < 49",
    "stationary": "SELECT user_id, m FROM (SELECT user_id, cast(cast(sum(cast(round(value * 100) AS bigint)) AS bigint) AS double) / cast(100 * count(*) AS double) AS m FROM (SELECT user_id, epoch_us(ts) AS u, value, max(epoch_us(ts)) OVER () AS top FROM events) e WHERE u > top - 3 * 86400000000 GROUP BY user_id) t WHERE m < 30",
    "avg_daily_active": "SELECT user_id, cast(cast(sum(h) AS bigint) AS double) / cast(count(*) AS double) AS m FROM (SELECT user_id, day, count(*) AS h FROM (SELECT user_id, u // 86400000000 AS day, u // 3600000000 AS hour FROM (SELECT user_id, epoch_us(ts) AS u, value FROM events) e GROUP BY 1, 2, 3 HAVING cast(sum(cast(round(value * 100) AS bigint)) AS double) / cast(100 * count(*) AS double) > 20) t GROUP BY user_id, day) d GROUP BY user_id",
}


def bench(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The raw form of a benchmark kind."""
    e = spark.read.parquet(f"{sf_dir}/events.parquet").withColumn("u", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)"))
    day = F.expr("u div 86400000000")
    mean = F.sum(F.round(F.col("value") * 100).cast("long")).cast("double") / (100 * F.count(F.lit(1))).cast("double")
    start = 1704067200000000
    if name == "host_max_8":
        return e.where((F.col("user_id") < 8) & (F.col("u") < start + 12 * 86400000000)).groupBy("user_id", day.alias("day")).agg(F.max("value").alias("m"))
    if name == "host_avg_all":
        return e.where(F.col("u") < start + 24 * 86400000000).groupBy("user_id", day.alias("day")).agg(mean.alias("m"))
    if name == "high_reading":
        return e.where("user_id = 8 AND value > 150").select("event_id", "value")
    if name == "low_latest":
        return e.groupBy("user_id").agg(F.max_by("value", "event_id").alias("v")).where("v < 49")
    if name == "stationary":
        top = e.agg(F.max("u").alias("top"))
        return e.join(F.broadcast(top), F.col("u") > F.col("top") - 3 * 86400000000).groupBy("user_id").agg(mean.alias("m")).where("m < 30")  # one row
    hours = e.groupBy("user_id", day.alias("day"), F.expr("u div 3600000000").alias("hour")).agg(mean.alias("v")).where("v > 20")
    days = hours.groupBy("user_id", "day").agg(F.count(F.lit(1)).alias("h"))
    return days.groupBy("user_id").agg((F.sum("h").cast("double") / F.count(F.lit(1)).cast("double")).alias("m"))


def dual_bench(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """The same kinds on the compressed per-user series (ids as clock), with the same groups by position."""
    store = store_for(spark, sf_dir, "user_value", eps=0.02)
    eng = DualEngine(store)
    q = {
        "host_max_8": Query(aggs=(("max", "v"),), tags="user_id < 8", between=(0, 39), bucket=5, by=("user_id",)),
        "host_avg_all": Query(aggs=(("avg", "v"),), between=(0, 59), bucket=10, by=("user_id",)),
        "high_reading": Query(("v",), tags="user_id = 8", where=Cmp("v", ">", 150.0)),
        "low_latest": Query(("v",), last=True),
        "stationary": Query(aggs=(("avg", "v"),), between=(40, 200), by=("user_id",)),
        "avg_daily_active": Query(aggs=(("count", "v"),), where=Cmp("v", ">", 20.0), bucket=10, by=("user_id",)),
    }[name]
    return eng.run(q)



BENCH_QUERIES = ("host_max_8", "host_avg_all", "high_reading", "low_latest", "stationary", "avg_daily_active")
