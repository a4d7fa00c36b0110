"""Segment and outlier tables on disk, behind one protocol: Parquet folders or catalog tables."""

from __future__ import annotations

import json
from typing import Protocol

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.bounds import ErrorBound
from ..sources.series import SeriesSpec
from .codec import CHUNK_LEN, Store, compress_long, long_form, store_of, written


class Backend(Protocol):
    def save(self, df: DataFrame, name: str, keys: list[str]) -> None: ...

    def load(self, spark: SparkSession, name: str, schema: str | None = None) -> DataFrame: ...


class ParquetBackend:
    """Folders partitioned by column; rows clustered by tags and chunk, so footers prune tag and position ranges."""

    def __init__(self, path: str):
        self.path = path.rstrip("/")

    def save(self, df: DataFrame, name: str, keys: list[str], mode: str = "overwrite") -> None:
        df.repartitionByRange(*keys).sortWithinPartitions(*keys).write.mode(mode).partitionBy("col").parquet(f"{self.path}/{name}")

    def load(self, spark: SparkSession, name: str, schema: str | None = None) -> DataFrame:
        """``schema`` is needed for a table without rows, which leaves no files."""
        reader = spark.read.schema(schema) if schema else spark.read
        return reader.parquet(f"{self.path}/{name}")


class TableBackend:
    """Catalog tables bucketed by tags and chunk: joins and groups on these keys need no exchange."""

    def __init__(self, prefix: str, buckets: int = 8):
        self.prefix, self.buckets = prefix, buckets

    def save(self, df: DataFrame, name: str, keys: list[str], mode: str = "overwrite") -> None:
        by = [k for k in keys if k != "pos"]
        df.write.mode(mode).bucketBy(self.buckets, *by).sortBy(*keys).saveAsTable(f"{self.prefix}_{name}")

    def load(self, spark: SparkSession, name: str, schema: str | None = None) -> DataFrame:
        return spark.table(f"{self.prefix}_{name}")


def insert(df: DataFrame, spec: SeriesSpec, backend, bound: ErrorBound | None = None, chunk_len: int = CHUNK_LEN, min_seg_len: int = 5, **how) -> None:
    """Compress and store; each (series, chunk) is one buffer."""
    bound = bound or ErrorBound(spec.kind, spec.eps)
    both = written(compress_long(long_form(df, spec), spec.tags, bound, chunk_len, min_len=min_seg_len, **how), "insert")
    s = store_of(both, spec.tags, bound, min_seg_len, chunk_len)
    keys = [*spec.tags, "chunk", "pos"]
    backend.save(s.segments, "segment", keys)
    backend.save(s.outliers, "outlier", keys)
    stats = s.segments.agg(F.max("n").alias("max_seg_len"), F.count(F.lit(1)).alias("segments")).first()
    about = {"tags": spec.tags, "values": spec.values, "kind": bound.kind, "eps": bound.eps, "min_seg_len": min_seg_len, "chunk_len": chunk_len, "max_seg_len": stats[0], "segments": stats[1]}
    about |= {"schemas": {n: ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in d.schema.fields) for n, d in (("segment", s.segments), ("outlier", s.outliers))}}
    spark = df.sparkSession
    row = spark.range(1).select(F.lit("catalog").alias("col"), F.lit(json.dumps(about)).alias("about"), F.lit(0).alias("chunk"), F.lit(0).alias("pos"), *[F.lit(None).cast("string").alias(t) for t in spec.tags])
    backend.save(row, "catalog", ["chunk", "pos"])


def open_store(spark: SparkSession, backend) -> Store:
    about = json.loads(backend.load(spark, "catalog").select("about").first()[0])
    tags = tuple(about["tags"])
    seg, out = (backend.load(spark, n, about["schemas"][n]) for n in ("segment", "outlier"))
    return Store(seg, out, tags, ErrorBound(about["kind"], about["eps"]), about["min_seg_len"], about["chunk_len"])
