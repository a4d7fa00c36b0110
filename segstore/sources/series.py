"""Time series derived from the given tables, as one SQL text each that Spark and DuckDB both run.

Sums are over integer cents, so both engines give the same doubles.  ``@us(x)`` stands for microseconds since
1970 of a timestamp without zone, the only place where the two dialects differ.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")

_CENTS = "cast(round({c} * 100) as bigint)"

SQL = {
    "user_cum": """
SELECT user_id, cast(row_number() OVER w - 1 AS bigint) AS pos, ts_us, cast(cast(sum(cents) OVER w AS bigint) AS double) / 100 AS v
FROM (SELECT user_id, event_id, @us(ts) AS ts_us, cast(round(value * 100) AS bigint) AS cents FROM events) e
WINDOW w AS (PARTITION BY user_id ORDER BY ts_us, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW)""",
    "event_ma": """
SELECT event_id AS pos, ts_us,
  cast(cast(sum(cents) OVER w64 AS bigint) AS double) / cast(100 * count(*) OVER w64 AS double) AS m64,
  cast(cast(sum(cents) OVER w256 AS bigint) AS double) / cast(100 * count(*) OVER w256 AS double) AS m256,
  cast(cast(sum(cents) OVER w1024 AS bigint) AS double) / cast(100 * count(*) OVER w1024 AS double) AS m1024
FROM (SELECT event_id, event_id div_op 65536 AS ch, @us(ts) AS ts_us, cast(round(value * 100) AS bigint) AS cents FROM events) e
WINDOW w64 AS (ORDER BY event_id ROWS BETWEEN 63 PRECEDING AND CURRENT ROW),
       w256 AS (ORDER BY event_id ROWS BETWEEN 255 PRECEDING AND CURRENT ROW),
       w1024 AS (ORDER BY event_id ROWS BETWEEN 1023 PRECEDING AND CURRENT ROW)""",
    "hourly": """
SELECT event_type, cast(@us(ts) div_op 3600000000 AS bigint) AS pos, cast(cast(sum(cast(round(value * 100) AS bigint)) AS bigint) AS double) / cast(100 * count(*) AS double) AS v, cast(count(*) AS bigint) AS n
FROM events GROUP BY event_type, cast(@us(ts) div_op 3600000000 AS bigint)""",
    "part_price": "SELECT p_partkey AS pos, p_retailprice AS v FROM part",
    "daily10x": """
SELECT cast(10 * rn + k AS bigint) AS pos, v0 + (v1 - v0) * cast(k AS double) / 10 AS v
FROM (SELECT row_number() OVER (ORDER BY d) - 1 AS rn, v AS v0, lead(v) OVER (ORDER BY d) AS v1
      FROM (SELECT @us(o_orderdate) AS d, cast(cast(sum(cast(round(o_totalprice * 100) AS bigint)) AS bigint) AS double) / 100 AS v FROM orders GROUP BY @us(o_orderdate)) t) s
CROSS JOIN (SELECT 0 AS k UNION ALL SELECT 1 UNION ALL SELECT 2 UNION ALL SELECT 3 UNION ALL SELECT 4 UNION ALL SELECT 5 UNION ALL SELECT 6 UNION ALL SELECT 7 UNION ALL SELECT 8 UNION ALL SELECT 9) ks
WHERE v1 IS NOT NULL""",
    "ship_multi": """
SELECT l_returnflag, l_linestatus, cast(@us(l_shipdate) div_op 86400000000 AS bigint) AS pos,
  cast(cast(sum(cast(round(l_quantity * 100) AS bigint)) AS bigint) AS double) / cast(100 * count(*) AS double) AS qty,
  cast(cast(sum(cast(round(l_extendedprice * 100) AS bigint)) AS bigint) AS double) / cast(100 * count(*) AS double) AS price,
  cast(cast(sum(cast(round(l_discount * 100) AS bigint)) AS bigint) AS double) / cast(100 * count(*) AS double) AS disc, cast(count(*) AS bigint) AS n
FROM lineitem GROUP BY l_returnflag, l_linestatus, cast(@us(l_shipdate) div_op 86400000000 AS bigint)""",
    "raw_noise": "SELECT event_id AS pos, value AS v FROM events",
    "geo_orders": """
SELECT r_name, n_name, cast(@us(o_orderdate) div_op 86400000000 AS bigint) AS pos, cast(cast(sum(cast(round(o_totalprice * 100) AS bigint)) AS bigint) AS double) / 100 AS v
FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
GROUP BY r_name, n_name, cast(@us(o_orderdate) div_op 86400000000 AS bigint)""",
    "user_value": "SELECT user_id, cast(row_number() OVER (PARTITION BY user_id ORDER BY @us(ts), event_id) - 1 AS bigint) AS pos, value AS v FROM events",
    "user_gap": """
SELECT user_id, cast(row_number() OVER w - 1 AS bigint) AS pos, ts_us, v,
  ts_us - lag(ts_us) OVER w AS gap
FROM (SELECT user_id, event_id, @us(ts) AS ts_us, value AS v FROM events) e
WINDOW w AS (PARTITION BY user_id ORDER BY ts_us, event_id)""",
}


@dataclass(frozen=True)
class SeriesSpec:
    """What a table of series is: its tags, its value columns and the bound they are stored under."""

    name: str
    tags: tuple[str, ...]
    values: tuple[str, ...]
    kind: str = "rel"
    eps: float = 0.01


SPECS = {
    "user_cum": SeriesSpec("user_cum", ("user_id",), ("v",)),
    "event_ma": SeriesSpec("event_ma", (), ("m64", "m256", "m1024")),
    "hourly": SeriesSpec("hourly", ("event_type",), ("v",), "rel", 0.02),
    "part_price": SeriesSpec("part_price", (), ("v",)),
    "daily10x": SeriesSpec("daily10x", (), ("v",)),
    "ship_multi": SeriesSpec("ship_multi", ("l_returnflag", "l_linestatus"), ("qty", "price", "disc")),
    "raw_noise": SeriesSpec("raw_noise", (), ("v",)),
    "geo_orders": SeriesSpec("geo_orders", ("r_name", "n_name"), ("v",)),
    "vec": SeriesSpec("vec", ("label", "vec_id"), ("v",), "abs", 0.02),
    "user_value": SeriesSpec("user_value", ("user_id",), ("v",), "rel", 0.02),
    "wave": SeriesSpec("wave", ("series",), ("v",), "abs", 1.0),
}


def sql_of(name: str, dialect: str) -> str:
    """The text for ``spark`` or ``duckdb``."""
    import re

    text = SQL[name]
    if dialect == "spark":
        return re.sub(r"@us\((\w+)\)", r"timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', \1)", text).replace("div_op", "div")
    return re.sub(r"@us\((\w+)\)", r"epoch_us(\1)", text).replace("div_op", "//")


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def run_sql(spark: SparkSession, sf_dir: str, text: str) -> DataFrame:
    """A statement over the given tables by name; only the tables it names are opened."""
    import re

    used = [t for t in TABLES if re.search(rf"\b{t}\b", text)]
    braced = text.replace("{", "{{").replace("}", "}}")
    for t in used:
        braced = re.sub(rf"(?<![\w.])(FROM|JOIN)\s+{t}\b", rf"\1 {{{t}}} AS {t}", braced, flags=re.I)
    return spark.sql(braced, **{t: table(spark, sf_dir, t) for t in used if "{" + t + "}" in braced})


def series(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A derived table: tags, pos, values (and ts_us for irregular ones).

    ``event_ma`` numbers events globally (one series); its windows look back at most 1,024 rows, so they are
    computed inside slices of 65,536 events that each carry the 1,023 rows before them, not in one task.
    """
    if name == "vec":
        e = table(spark, sf_dir, "embeddings")
        return e.select("label", "vec_id", F.posexplode("embedding").alias("pos", "v")).select("label", "vec_id", F.col("pos").cast("long").alias("pos"), F.col("v").cast("double").alias("v"))
    if name == "event_ma":
        return _moving_averages(table(spark, sf_dir, "events"))
    return run_sql(spark, sf_dir, sql_of(name, "spark"))


def _moving_averages(events: DataFrame, slice_rows: int = 65_536, widths: tuple[int, ...] = (64, 256, 1024)) -> DataFrame:
    from pyspark.sql import Window

    e = events.select("event_id", F.expr("timestampdiff(MICROSECOND, TIMESTAMP_NTZ'1970-01-01 00:00:00', ts)").alias("ts_us"), F.round(F.col("value") * 100).cast("long").alias("cents"))
    own = F.expr(f"event_id div {slice_rows}")
    tail = e.where(F.col("event_id") % slice_rows >= slice_rows - max(widths) + 1)
    rows = e.withColumn("ch", own).withColumn("own", F.lit(True)).unionByName(tail.withColumn("ch", own + 1).withColumn("own", F.lit(False)))
    out = rows
    for w in widths:
        over = Window.partitionBy("ch").orderBy("event_id").rowsBetween(-w + 1, 0)
        out = out.withColumn(f"m{w}", F.sum("cents").over(over).cast("double") / (100 * F.count(F.lit(1)).over(over)).cast("double"))
    return out.where("own").select(F.col("event_id").alias("pos"), "ts_us", *[f"m{w}" for w in widths])


def wave(spark: SparkSession, n: int, series_count: int = 4, half: int = 250) -> DataFrame:
    """Triangle waves of integer slope with a spike of 500 at every position p with p % 997 = 500."""
    p = F.col("id") % n
    s = (F.col("id") / n).cast("int")
    turn = p % (2 * half)
    base = F.when(turn < half, turn).otherwise(2 * half - turn) * (s + 1)
    spike = p % 997 == 500
    return spark.range(n * series_count).select(s.alias("series"), p.alias("pos"), (base + F.when(spike, 500).otherwise(0)).cast("double").alias("v"), spike.alias("is_spike"))


def long_form(df: DataFrame, spec: SeriesSpec) -> DataFrame:
    """(tags, col, pos, v): one row for each value, nulls kept."""
    cols = F.array(*[F.struct(F.lit(c).alias("col"), F.col(c).cast("double").alias("v")) for c in spec.values])
    return df.select(*spec.tags, "pos", F.explode(cols).alias("_x")).select(*spec.tags, F.col("_x.col").alias("col"), F.col("pos").cast("long").alias("pos"), F.col("_x.v").alias("v"))


def dense(df: DataFrame, spec: SeriesSpec) -> DataFrame:
    """Positions renumbered 0, 1, 2, ... inside each series by the old ones (an auto-increment clock for irregular
    time).  Ranks are local to slices of 65,536 old positions, and a prefix sum over the slices is added."""
    from pyspark.sql import Window

    s = df.withColumn("_ch", F.expr("pos div 65536"))
    counts = s.groupBy(*spec.tags, "_ch").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*spec.tags).orderBy("_ch").rowsBetween(Window.unboundedPreceding, -1)
    offs = counts.select(*spec.tags, "_ch", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    r = F.row_number().over(Window.partitionBy(*spec.tags, "_ch").orderBy("pos")) - 1
    out = s.withColumn("_r", r).join(offs, [*spec.tags, "_ch"])
    return out.withColumn("pos", (F.col("_r") + F.col("_o")).cast("long")).drop("_ch", "_r", "_o")


def interpolate_gaps(df: DataFrame, tags: tuple[str, ...], value: str = "v") -> DataFrame:
    """A regular grid from the least to the greatest position of each series; holes get the straight line between
    their neighbours.  Each row spans to the next one, so no grid is made and joined."""
    from pyspark.sql import Window

    w = Window.partitionBy(*tags).orderBy("pos")
    nxt = df.select(*tags, "pos", F.col(value).alias("v0"), F.lead("pos").over(w).alias("p1"), F.lead(value).over(w).alias("v1"))
    steps = F.sequence(F.lit(0), F.coalesce(F.col("p1") - F.col("pos") - 1, F.lit(0)))
    each = nxt.withColumn("k", F.explode(steps))
    v = F.when(F.col("k") == 0, F.col("v0")).otherwise(F.col("v0") + (F.col("v1") - F.col("v0")) * F.col("k").cast("double") / (F.col("p1") - F.col("pos")).cast("double"))
    return each.select(*tags, (F.col("pos") + F.col("k")).cast("long").alias("pos"), v.alias(value))


def jitter_time(df: DataFrame, rate: float, step: int, seed: int = 0, key: str = "pos") -> DataFrame:
    """ts of a regular clock with a share ``rate`` of points moved by less than half a step: the order is kept."""
    h = F.pmod(F.xxhash64(key, F.lit(seed)), F.lit(1_000_000))
    move = F.pmod(F.xxhash64(key, F.lit(seed + 1)), F.lit(max(1, step - 1))) - F.lit((step - 1) // 2)
    shift = F.when(h < int(rate * 1_000_000), F.greatest(F.lit(-((step - 1) // 2)), F.least(F.lit((step - 1) // 2), move))).otherwise(F.lit(0))
    return df.withColumn("ts_us", (F.col(key) * step + shift).cast("long"))
