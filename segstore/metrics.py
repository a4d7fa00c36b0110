"""Measures of compression, accuracy and effort."""

from __future__ import annotations

import time

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .functions.bounds import varint_len, zigzag
from .operators.codec import Store


def shape(store: Store, by: tuple[str, ...] = ("col",)) -> DataFrame:
    """by, points, segments, outliers, sptp (segments a thousand points, lead segments left out) and outlier_rate."""
    s = store.segments.groupBy(*by).agg(F.sum("n").cast("long").alias("points"), F.count_if(~F.col("lead")).alias("segments"))
    o = store.outliers.groupBy(*[F.col(c).alias(f"_{c}") for c in by]).agg(F.count(F.lit(1)).alias("outliers"))
    j = s.join(o, [F.col(c).eqNullSafe(F.col(f"_{c}")) for c in by], "left").withColumn("outliers", F.coalesce("outliers", F.lit(0)))
    return j.select(*by, "points", "segments", "outliers", (1000.0 * F.col("segments") / F.col("points")).alias("sptp"), (F.col("outliers") / F.col("points")).alias("outlier_rate"))


def segment_bytes(slope: str = "bf16", with_length: bool = False) -> Column:
    """Bytes of a segment row: start by difference, 32-bit intercept, slope in its format, and the length if asked for."""
    start = varint_len(F.coalesce(F.col("pos") - F.lag("pos").over(Window.partitionBy("col", "chunk").orderBy("pos")), F.lit(0).cast("long")))
    size = start + 4 + {"bf16": 2, "f32": 4, "f64": 8}[slope]
    return size + varint_len(F.col("n").cast("long")) if with_length else size


def outlier_bytes() -> Column:
    gap = varint_len(F.coalesce(F.col("pos") - F.lag("pos").over(Window.partitionBy("col", "chunk").orderBy("pos")), F.lit(0).cast("long")))
    return gap + F.when(F.col("q").isNull(), F.lit(9)).otherwise(varint_len(zigzag(F.col("q"))))


def ratio(store: Store, slope: str = "bf16", with_length: bool = False) -> DataFrame:
    """(points, bytes, ratio): 8 bytes a value before, encoded segments and outliers after."""
    over = [*store.tags, "col", "chunk"]
    w = Window.partitionBy(*over).orderBy("pos")
    gap = varint_len(F.coalesce(F.col("pos") - F.lag("pos").over(w), F.lit(0).cast("long")))
    each = gap + 4 + {"bf16": 2, "f32": 4, "f64": 8}[slope]
    if with_length:
        each = each + varint_len(F.col("n").cast("long"))
    s = store.segments.select("n", each.alias("b")).agg(F.sum("n").alias("points"), F.sum("b").alias("sb"))
    q = F.when(F.col("q").isNull(), F.lit(9)).otherwise(varint_len(zigzag(F.col("q"))))
    o = store.outliers.select((gap + q).alias("b")).agg(F.coalesce(F.sum("b"), F.lit(0)).alias("ob"))
    j = s.crossJoin(o)  # one row each
    return j.select("points", (F.col("sb") + F.col("ob")).alias("bytes"), (8.0 * F.col("points") / (F.col("sb") + F.col("ob"))).alias("ratio"))


def disk_bytes(df: DataFrame) -> int:
    """Bytes of the files a DataFrame reads."""
    spark = df.sparkSession
    conf, hadoop = spark._jsparkSession.sessionState().newHadoopConf(), spark._jvm.org.apache.hadoop.fs
    total = 0
    for f in df.inputFiles():
        p = hadoop.Path(f)
        total += p.getFileSystem(conf).getFileStatus(p).getLen()
    return total


def accuracy(got: DataFrame, exact: DataFrame, by: list[str], value: str = "value", truth: str = "truth") -> DataFrame:
    """One row: mean signed and absolute relative error of the value and of e, shares inside e +- 3 std and inside
    [lb, ub], and the L2 distance of the normalized group vectors."""
    j = got.join(exact, by) if by else got.crossJoin(exact)
    v, t, tol = F.col(value), F.col(truth), F.abs(F.col(truth)) * 1e-9
    total = Window.partitionBy(F.lit(1))
    j = j.withColumns({"_nv": v / F.sqrt(F.sum(v * v).over(total)), "_nt": t / F.sqrt(F.sum(t * t).over(total))})
    cols = [F.avg((v - t) / t).alias("err"), F.avg(F.abs((v - t) / t)).alias("abs_err"), F.sqrt(F.sum(F.pow(F.col("_nv") - F.col("_nt"), 2))).alias("distribution_error")]
    if "e" in got.columns:
        cols += [F.avg((F.col("e") - t) / t).alias("e_err"), F.avg(F.abs((F.col("e") - t) / t)).alias("e_abs_err")]
    if "lb" in got.columns:
        cols.append(F.avg(((t >= F.col("lb") - tol) & (t <= F.col("ub") + tol)).cast("double")).alias("in_bounds"))
    if "std" in got.columns:
        cols.append(F.avg((F.abs(t - F.col("e")) <= 3 * F.col("std") + tol).cast("double")).alias("in_3_sigma"))
    return j.agg(*cols)


def seconds(df: DataFrame) -> float:
    """Wall time of running a plan without keeping its rows."""
    t = time.perf_counter()
    df.write.format("noop").mode("overwrite").save()
    return time.perf_counter() - t


def throughput(points: int, took: float) -> float:
    """Megabytes a second, at 8 bytes a value."""
    return 8.0 * points / 1e6 / max(took, 1e-9)
