"""Experiments: strategies, ratios, ablations, bounds, queries, styles, accuracy, irregular time, backends.

Each returns a DataFrame of measures; timings are wall clock of this machine.
"""

from __future__ import annotations

import time
from dataclasses import replace
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import metrics
from .baselines.codecs import BOUNDED, LOSSLESS, codec_sizes
from .functions.bounds import ErrorBound
from .operators import query as dual
from .operators.codec import Store, audit, compress, decompress, written
from .operators.segmenters import DETECTORS, SEGMENTERS
from .operators.store import ParquetBackend, TableBackend, insert, open_store
from .plans import workloads
from .plans.query import DualEngine, ModelEngine, RawEngine, ReconstructEngine, SampleEngine
from .sources.series import dense, jitter_time, long_form

TRAINING = ("event_ma", "daily10x", "user_cum")


def _all(parts: list[DataFrame]) -> DataFrame:
    return reduce(DataFrame.unionByName, parts)


def strategies(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("daily10x",), detectors=tuple(DETECTORS), segmenters=("fixed50", "top_down", "bottom_up", "extreme", "swab", "cone")) -> DataFrame:
    """(series, detector, segmenter, points, segments, outliers, sptp, outlier_rate, n_violations) of every combination."""
    out = []
    for name in names:
        spec = workloads.ALL[name]
        rows = workloads.rows_of(spark, sf_dir, name)
        points = long_form(rows, spec)
        for d in detectors:
            for s in segmenters:
                st = compress(rows, spec, detector=DETECTORS[d], segmenter=SEGMENTERS[s])
                shape = metrics.shape(st, ("col",)).agg(F.sum("points").alias("points"), F.sum("segments").alias("segments"), F.sum("outliers").alias("outliers"))
                bad = audit(points, decompress(st), spec.tags, st.bound).agg(F.sum("n_violations").alias("n_violations"))
                both = shape.crossJoin(bad)
                out.append(both.select(F.lit(name).alias("series"), F.lit(d).alias("detector"), F.lit(s).alias("segmenter"), "points", "segments", "outliers", (1000 * F.col("segments") / F.col("points")).alias("sptp"), (F.col("outliers") / F.col("points")).alias("outlier_rate"), "n_violations"))
    return _all(out)


def ratios(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = TRAINING) -> DataFrame:
    """(series, method, points, bytes, ratio) of the segment store and of every codec."""
    out = []
    for name in names:
        spec = workloads.ALL[name]
        rows = workloads.rows_of(spark, sf_dir, name)
        st = workloads.store_for(spark, sf_dir, name)
        out.append(metrics.ratio(st).select(F.lit(name).alias("series"), F.lit("segstore").alias("method"), "points", "bytes", "ratio"))
        sizes = codec_sizes(long_form(rows, spec), spec.tags, st.bound, [*LOSSLESS, *BOUNDED])
        out.append(sizes.select(F.lit(name).alias("series"), F.col("codec").alias("method"), F.col("n").alias("points"), "bytes", (8.0 * F.col("n") / F.col("bytes")).alias("ratio")))
    return _all(out)


def ablations(spark: SparkSession, sf_dir: str, names: tuple[str, ...] = ("event_ma", "daily10x")) -> DataFrame:
    """(series, variant, bytes, ratio): the full codec, without outlier skipping, fixed segments, plane-coded outliers,
    32-bit slopes, models only and models with all errors."""
    out = []
    for name in names:
        spec = workloads.ALL[name]
        rows = workloads.rows_of(spark, sf_dir, name)
        full = compress(rows, spec)
        variants = {
            "full": (full, "bf16"),
            "no_detect": (compress(rows, spec, skip=False, min_seg_len=1), "bf16"),
            "fixed50": (compress(rows, spec, segmenter=SEGMENTERS["fixed50"]), "bf16"),
            "slope_f32": (compress(rows, spec, slope="f32"), "f32"),
        }
        for v, (st, slope) in variants.items():
            out.append(metrics.ratio(st, slope).select(F.lit(name).alias("series"), F.lit(v).alias("variant"), "bytes", "ratio"))
        base = metrics.ratio(full).select("points", "bytes")
        o = full.outliers.withColumn("v", F.coalesce("raw", full.bound.dequantize_column(F.col("q"), dual.line(F.col("a"), F.col("b"), F.col("pos") - F.col("seg_pos")))))
        planes = codec_sizes(o.select(*spec.tags, "col", "pos", "v"), spec.tags, full.bound, ["byteplane"]).agg(F.coalesce(F.sum("bytes"), F.lit(0)).alias("pb"))
        q = full.outliers.agg(F.coalesce(F.sum(metrics.varint_len(metrics.zigzag(F.coalesce("q", F.lit(0).cast("long"))))), F.lit(0)).alias("qb"), F.count(F.lit(1)).alias("o"))
        j = base.crossJoin(planes).crossJoin(q)  # one row each
        out.append(j.select(F.lit(name).alias("series"), F.lit("byteplane_outliers").alias("variant"), (F.col("bytes") - F.col("qb") + F.col("pb")).alias("bytes"), (8.0 * F.col("points") / (F.col("bytes") - F.col("qb") + F.col("pb"))).alias("ratio")))
        seg_only = metrics.ratio(type(full)(full.segments, full.outliers.where("false"), full.tags, full.bound))
        out.append(seg_only.select(F.lit(name).alias("series"), F.lit("no_errors").alias("variant"), "bytes", "ratio"))
        out.append(j.select(F.lit(name).alias("series"), F.lit("all_errors").alias("variant"), (F.col("bytes") + F.col("points") - F.col("o")).alias("bytes"), (8.0 * F.col("points") / (F.col("bytes") + F.col("points") - F.col("o"))).alias("ratio")))
    return _all(out)


def eps_sweep(spark: SparkSession, sf_dir: str, name: str = "event_ma", sizes: tuple[float, ...] = (0.0025, 0.005, 0.01, 0.02, 0.04)) -> DataFrame:
    """(eps, ratio, outliers): the ratio grows and the outliers fall as the bound grows."""
    spec = workloads.ALL[name]
    rows = workloads.rows_of(spark, sf_dir, name)
    out = []
    for eps in sizes:
        st = compress(rows, spec, ErrorBound("rel", eps))
        o = st.outliers.agg(F.count(F.lit(1)).alias("outliers"))
        out.append(metrics.ratio(st).crossJoin(o).select(F.lit(eps).alias("eps"), "ratio", "outliers"))
    return _all(out)


def engines(spark: SparkSession, sf_dir: str, name: str = "event_ma", pieces: tuple[str, ...] = ("tq1", "tq2", "tq4_sum")) -> DataFrame:
    """(query, engine, seconds) for the dual-mode engine and those it is compared with."""
    spec = workloads.ALL[name]
    rows = workloads.rows_of(spark, sf_dir, name)
    st = workloads.store_for(spark, sf_dir, name)
    made = {"dual": DualEngine(st), "raw": RawEngine(rows, spec.tags), "reconstruct": ReconstructEngine(st, spec.values), "model": ModelEngine(rows, spec), "sample": SampleEngine(rows, spec.tags)}
    got = [(q, e, metrics.seconds(x.run(workloads.TEMPLATES[q][1]))) for q in pieces for e, x in made.items()]
    values = ", ".join(f"('{q}', '{e}', {s:.6f}D)" for q, e, s in got)
    return spark.sql(f"SELECT * FROM VALUES {values} AS t(query, engine, seconds)")


def accuracy(spark: SparkSession, sf_dir: str, fns: tuple[str, ...] = ("sum", "avg"), width: int = 500) -> DataFrame:
    """(fn and the measures of ``metrics.accuracy``) of a filtered aggregate by buckets, against the raw rows."""
    st = workloads.store_for(spark, sf_dir, "event_ma")
    rows = workloads.rows_of(spark, sf_dir, "event_ma")
    _, q = workloads.TEMPLATES["tq4_sum"]
    out = []
    for fn in fns:
        woven = dual.by_bucket(dual.weave(st, ["m256", "m64", "m1024"], q.between), width)
        f = dual.filtered(st, woven, ["m256", "m64", "m1024"], q.where, "EBS", "m256")
        got = dual.aggregate(st, f, fn, "m256", ["bucket"], "EBS")
        make = F.sum if fn == "sum" else F.avg
        exact = rows.where(F.col("pos").between(*q.between) & q.where.value(F.col)).groupBy(F.expr(f"pos div {width}").alias("bucket")).agg(make("m256").alias("truth"))
        out.append(metrics.accuracy(got, exact, ["bucket"]).select(F.lit(fn).alias("fn"), "*"))
    return _all(out)


def irregular(spark: SparkSession, sf_dir: str, rates: tuple[float, ...] = (0.0, 0.01, 0.1)) -> DataFrame:
    """(rate, ratio): ratio with the timestamps as one more column, coded by second differences."""
    rows = workloads.rows_of(spark, sf_dir, "event_ma")
    spec = workloads.ALL["event_ma"]
    st = workloads.store_for(spark, sf_dir, "event_ma")
    out = []
    for rate in rates:
        t = jitter_time(rows.select("pos"), rate, 1000)
        points = t.select(F.lit("ts").alias("col"), "pos", F.col("ts_us").cast("double").alias("v"))
        ts = codec_sizes(points, (), st.bound, ["splitdouble"]).select(F.col("bytes").alias("tb")) if rate else spark.range(1).select(F.lit(0).alias("tb"))
        out.append(metrics.ratio(st).crossJoin(ts).select(F.lit(rate).alias("rate"), (8.0 * F.col("points") / (F.col("bytes") + F.col("tb"))).alias("ratio")))
    del spec
    return _all(out)


def backends_equal(spark: SparkSession, sf_dir: str, path: str) -> DataFrame:
    """One row: whether folders and catalog tables hold the same segments and outliers, and answer a query alike."""
    rows, spec = workloads.rows_of(spark, sf_dir, "part_price"), workloads.ALL["part_price"]
    a, b = ParquetBackend(f"{path}/folders"), TableBackend("seg_" + path.rstrip("/").rsplit("/", 1)[-1].replace("-", "_"))
    for x in (a, b):
        insert(rows, spec, x)
    sa, sb = open_store(spark, a), open_store(spark, b)
    cols = ["col", "chunk", "pos", "n", "a", "b"]
    same = sa.segments.select(*cols).exceptAll(sb.segments.select(*cols)).count() == 0 and sa.segments.count() == sb.segments.count()
    q = workloads.Query(aggs=(("sum", "v"),), between=(100, 1500))
    same = same and DualEngine(sa).run(q).first()[0] == DualEngine(sb).run(q).first()[0]
    for t in ("segment", "outlier", "catalog"):
        spark.sql(f"DROP TABLE IF EXISTS {b.prefix}_{t}")
    return spark.range(1).select(F.lit(bool(same)).alias("same"))


def range_lookup(spark: SparkSession, sf_dir: str, lo: int, hi: int) -> DataFrame:
    """(user_id, first, last): positions of the events of each user in a range of microseconds."""
    rows = dense(workloads.rows_of(spark, sf_dir, "user_cum"), workloads.ALL["user_cum"])
    return rows.where(F.col("ts_us").between(lo, hi)).groupBy("user_id").agg(F.min("pos").alias("first"), F.max("pos").alias("last"))


# times ------------------------------------------------------------------------------------------

#: Series and queries of the timed comparison of engines.
TIMED = ("tq1", "tq2", "tq3_sum", "tq4_sum", "q6_agg_range", "q9_latest", "q10_time_bucket")
RECONSTRUCTED = ("tq1", "tq4_sum")
RANGES = (100, 1_000, 10_000)


def on_disk(spark, sf_dir: str, name: str, folder: str) -> tuple[Store, DataFrame, dict[str, float]]:
    """A series as segments and outliers on disk, as sorted raw rows beside it, and what inserting each took.  Both are made from
    one table of the rows, written first, so that deriving the series is in neither time."""
    spec = workloads.ALL[name]
    rows = written(workloads.rows_of(spark, sf_dir, name), f"rows-{name}")
    points = rows.count() * len(spec.values)
    t = time.perf_counter()
    insert(rows, spec, backend := ParquetBackend(f"{folder}/{name}"))
    took = time.perf_counter() - t
    keys, at = [*spec.tags, "pos"], f"{folder}/{name}/raw"
    t = time.perf_counter()
    rows.repartitionByRange(*keys).sortWithinPartitions(*keys).write.parquet(at)
    plain = time.perf_counter() - t
    st, raw = open_store(spark, backend), spark.read.schema(rows.schema).parquet(at)
    size = metrics.disk_bytes(st.segments) + metrics.disk_bytes(st.outliers)
    return st, raw, {
        "insert_s": took, "insert_mb_per_s": metrics.throughput(points, took), "insert_raw_s": plain, "insert_raw_mb_per_s": metrics.throughput(points, plain),
        "disk_bytes": size, "disk_bytes_raw": metrics.disk_bytes(raw), "values": points,
    }


def timed(df_of) -> tuple[float, float, float]:
    """Seconds of building and running a query for the first time, of building and running it anew, and of running what was built
    once more (Spark plans it again; the expressions are there)."""
    took = []
    for again in (False, False, True):
        t = time.perf_counter()
        df = df if again else df_of()
        metrics.seconds(df)
        took.append(time.perf_counter() - t)
    return tuple(took)


def engine_times(spark, sf_dir: str, folder: str) -> tuple[dict[str, float], dict[str, dict[str, float]]]:
    """Seconds of each query on segments and outliers, on raw rows and on rows made from the segments first, all read from disk:
    the three of ``timed``, as ``<label>_first``, ``<label>`` and ``<label>_prepared``; TQ1 by length of range; TQ4 by style.  And the insertion measures."""
    kinds, out, inserted, made = {**workloads.IOT, **workloads.TEMPLATES}, {}, {}, {}

    def put(label: str, df_of) -> None:
        out[f"{label}_first"], out[label], out[f"{label}_prepared"] = timed(df_of)

    for name in dict.fromkeys(kinds[k][0] for k in TIMED):
        st, raw, inserted[name] = on_disk(spark, sf_dir, name, folder)
        spec = workloads.ALL[name]
        made[name] = {"dual": DualEngine(st), "raw": RawEngine(raw, spec.tags), "reconstruct": ReconstructEngine(st, spec.values)}
    for kind in TIMED:
        name, q = kinds[kind]
        for label, eng in made[name].items():
            if label == "reconstruct" and kind not in RECONSTRUCTED:
                continue
            put(f"{kind}_{label}", lambda: eng.run(q))
    for size in RANGES:
        name, q = kinds["tq1"]
        for label in ("dual", "raw"):
            put(f"tq1_{size}_{label}", lambda: made[name][label].run(replace(q, between=(1_000, 999 + size))))
    name, q = kinds["tq4_sum"]
    for style in ("EB",):
        put(f"tq4_sum_dual_{style}", lambda: made[name]["dual"].run(replace(q, style=style)))
    return out, inserted
