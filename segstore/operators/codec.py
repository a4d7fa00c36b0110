"""Distributed compression and decompression.

Points in long form (tags, col, pos, v) are cut into chunks of ``chunk_len`` positions; one exchange brings a
(tags, col, chunk) together, and the cone runs once over it.  Segments and outliers leave in one tagged table, written once;
both sides are filters of it.  A hot series is many chunks, so no task holds more than a chunk.
"""

from __future__ import annotations

import tempfile
import uuid
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound
from ..sources.series import SeriesSpec, long_form
from .cone import compress_chunk

CHUNK_LEN = 65_536


def shared_dir(spark: SparkSession) -> str:
    """``spark.checkpoint.dir``; a temporary folder only where it is unset and all runs on this machine (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getCheckpointDir()
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="segstore-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


def written(df: DataFrame, name: str = "table") -> DataFrame:
    """``df`` as a table in the folder all executors share: computed once, whatever reads it."""
    path = f"{shared_dir(df.sparkSession)}/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


@dataclass
class Store:
    """Segments and outliers of a table of series, and what was agreed when they were made."""

    segments: DataFrame
    outliers: DataFrame
    tags: tuple[str, ...]
    bound: ErrorBound
    min_seg_len: int = 5
    chunk_len: int = CHUNK_LEN
    bounds: dict[str, ErrorBound] = field(default_factory=dict)  # of single columns

    def bound_of(self, col: str) -> ErrorBound:
        return self.bounds.get(col, self.bound)

    @property
    def max_seg_len(self) -> int:
        return self.segments.agg(F.max("n")).first()[0] or 0


def compress_long(points: DataFrame, tags: tuple[str, ...], bound: ErrorBound, chunk_len: int = CHUNK_LEN, **how) -> DataFrame:
    """The tagged table: tags, col, chunk, kind ('s' or 'o'), pos, n, seg_pos, a, b, q, raw, lead."""
    chunked = points.select(*tags, "col", F.expr(f"pos div {chunk_len}").alias("chunk"), "pos", "v")
    keys = [*tags, "col", "chunk"]

    def run(key, rows):
        seg, out = compress_chunk(rows.column("pos").to_numpy(), rows.column("v").to_numpy(zero_copy_only=False).astype(float), bound, **how)
        m, o = len(seg["pos"]), len(out["pos"])
        none_m, none_o = np.zeros(m), np.zeros(o)
        data = {k: pa.array([x.as_py()] * (m + o), rows.schema.field(k).type) for k, x in zip(keys, key, strict=True)}
        data["kind"] = pa.array(["s"] * m + ["o"] * o)
        data["pos"] = pa.array(np.concatenate([seg["pos"], out["pos"]]).astype(np.int64))
        data["n"] = pa.array(np.concatenate([seg["n"], none_o]).astype(np.int32))
        data["seg_pos"] = pa.array(np.concatenate([seg["pos"], out["seg_pos"]]).astype(np.int64))
        data["a"] = pa.array(np.concatenate([seg["a"], out["a"]]))
        data["b"] = pa.array(np.concatenate([seg["b"], out["b"]]))
        data["q"] = pa.array(np.concatenate([none_m, out["q"]]).astype(np.int64), mask=np.concatenate([np.ones(m, bool), ~out["ok"]]))
        data["raw"] = pa.array(np.concatenate([none_m, out["raw"]]), mask=np.concatenate([np.ones(m, bool), out["ok"] | np.isnan(out["raw"])]))
        data["lead"] = pa.array(np.concatenate([seg["lead"], np.zeros(o, bool)]))
        return pa.table(data)

    types = {f.name: f.dataType.simpleString() for f in chunked.schema.fields}
    schema = ", ".join(f"`{k}` {types[k]}" for k in keys) + ", kind string, pos bigint, n int, seg_pos bigint, a double, b double, q bigint, raw double, lead boolean"
    return chunked.groupBy(*keys).applyInArrow(run, schema)


def compress(df: DataFrame, spec: SeriesSpec, bound: ErrorBound | None = None, chunk_len: int = CHUNK_LEN, min_seg_len: int = 5, **how) -> Store:
    bound = bound or ErrorBound(spec.kind, spec.eps)
    both = written(compress_long(long_form(df, spec), spec.tags, bound, chunk_len, min_len=min_seg_len, **how), "compressed")
    return store_of(both, spec.tags, bound, min_seg_len, chunk_len)


def store_of(both: DataFrame, tags: tuple[str, ...], bound: ErrorBound, min_seg_len: int = 5, chunk_len: int = CHUNK_LEN) -> Store:
    seg = both.where("kind = 's'").select(*tags, "col", "chunk", "pos", "n", "a", "b", "lead")
    out = both.where("kind = 'o'").select(*tags, "col", "chunk", "pos", "seg_pos", "a", "b", "q", "raw")
    return Store(seg, out, tags, bound, min_seg_len, chunk_len)


def line(a: Column, b: Column, offset: Column) -> Column:
    """f of a segment: one expression wherever it is needed, so that all parts agree bit for bit."""
    return a.cast("double") + b.cast("double") * offset.cast("double")


def outlier_value(store: Store, col: Column | None = None) -> Column:
    """v' of an outlier row."""
    f = line(F.col("a"), F.col("b"), F.col("pos") - F.col("seg_pos"))
    back = store.bound.dequantize_column(F.col("q"), f)
    for name, bound in store.bounds.items():
        back = F.when(F.col("col") == name, bound.dequantize_column(F.col("q"), f)).otherwise(back)
    return F.coalesce(F.col("raw"), back)


def decompress(store: Store, col: str | None = None) -> DataFrame:
    """(tags, col, pos, v, outlier): every stored position once; null where the value stored was null."""
    seg, out = store.segments, store.outliers
    if col is not None:
        seg, out = seg.where(F.col("col") == col), out.where(F.col("col") == col)
    keys = [*store.tags, "col", "chunk"]
    grid = seg.select(*keys, "a", "b", F.col("pos").alias("p0"), F.explode(F.sequence(F.col("pos"), F.col("pos") + F.col("n") - 1)).alias("pos"))
    grid = grid.select(*keys, "pos", line(F.col("a"), F.col("b"), F.col("pos") - F.col("p0")).alias("f"))
    special = out.select(*keys, "pos", outlier_value(store).alias("o"), F.lit(True).alias("is_out"))
    on = [*keys, "pos"]
    cond = [grid[k].eqNullSafe(special[k]) for k in store.tags] + [grid[k] == special[k] for k in on if k not in store.tags]
    joined = grid.join(special, cond, "left")
    v = F.when(F.col("is_out"), F.col("o")).otherwise(F.col("f"))
    return joined.select(*[grid[k] for k in [*store.tags, "col"]], grid["pos"], v.alias("v"), F.coalesce("is_out", F.lit(False)).alias("outlier"))


def audit(points: DataFrame, decoded: DataFrame, tags: tuple[str, ...], bound: ErrorBound, by: tuple[str, ...] = ("col",)) -> DataFrame:
    """by, n (points), n_violations and n_missing: points that are not there or break their bound."""
    d = decoded.select(*[F.col(t).alias(f"_{t}") for t in tags], F.col("col").alias("_col"), F.col("pos").alias("_pos"), F.col("v").alias("w"), F.lit(True).alias("there"))
    on = [F.col(t).eqNullSafe(F.col(f"_{t}")) for t in tags] + [F.col("col") == F.col("_col"), F.col("pos") == F.col("_pos")]
    j = points.join(d, on, "left")
    slack = 1e-9
    if bound.kind == "abs":
        ok = F.abs(F.col("v") - F.col("w")) <= bound.eps * (1 + slack)
    else:
        ok = (F.abs(F.col("w")) <= F.abs(F.col("v")) * ((1 + bound.eps) * (1 + slack))) & (F.abs(F.col("w")) >= F.abs(F.col("v")) / ((1 + bound.eps) * (1 + slack))) & (F.signum("v") == F.signum("w"))
    ok = F.when(F.col("v").isNull() | F.isnan("v"), F.lit(True)).otherwise(F.coalesce(ok, F.lit(False)))
    return j.groupBy(*by).agg(F.count(F.lit(1)).alias("n"), F.count_if(~ok).alias("n_violations"), F.count_if(F.col("there").isNull()).alias("n_missing"))
