"""Shared plumbing: tables, memory of workers, written intermediate tables, size-checked broadcasts, components."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.settings import small_broadcasts  # noqa: F401

#: A side is broadcast only after its rows were counted and found to be at most this many.
BROADCAST_ROWS = 200_000
#: Rows that one Arrow batch hands to Python: bounds the memory of batches of long texts.
ARROW_ROWS = 2_000
#: Bytes after which such a batch ends whatever its rows (a single longer text is a batch of its own).
ARROW_BYTES = 16 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def arrow_rows(spark: SparkSession, rows: int = ARROW_ROWS) -> None:
    """Keep Arrow batches small, by rows and by bytes; runtime settings that change no result."""
    spark.conf.set("spark.sql.execution.arrow.maxRecordsPerBatch", str(rows))
    spark.conf.set("spark.sql.execution.arrow.maxBytesPerBatch", str(ARROW_BYTES))


_kept: list = [None, None]


def kept_by_worker(key, make):
    """What this worker process keeps under ``key`` from task to task, made when first asked for; no result depends on it.

    One thing at a time, gone before another is made: each may take hundreds of MB, and the stages of a session share their workers."""
    if _kept[0] != key:
        _kept[:] = None, None
        _kept[:] = key, make()
    return _kept[1]


def nothing_kept() -> None:
    """What this worker process keeps for another operator goes: asked for by tasks that keep nothing themselves, so that it does not
    stand beside the memory of the stages that follow."""
    _kept[:] = None, None


def shared_dir(spark: SparkSession) -> str:
    """The folder all executors share: ``spark.checkpoint.dir``, or a temporary one where it is unset and all
    runs on this machine (tests)."""
    base = spark.conf.get("spark.checkpoint.dir", None)
    if base is None:
        base = spark.sparkContext.getCheckpointDir()
    if base is None:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        base = tempfile.mkdtemp(prefix="segstore-")
        spark.sparkContext.setCheckpointDir(base)
    return base.rstrip("/")


class Stages:
    """Tables written to the shared folder to cut lineage; ``drop`` frees those no longer needed."""

    def __init__(self, spark: SparkSession, name: str):
        self.spark, self.root, self.n = spark, f"{shared_dir(spark)}/{name}-{uuid.uuid4().hex}", 0

    def put(self, df: DataFrame) -> DataFrame:
        self.n += 1
        path = f"{self.root}/{self.n}"
        df.write.parquet(path)
        out = self.spark.read.schema(df.schema).parquet(path)
        out._staged_at = path
        return out

    def drop(self, *frames: DataFrame) -> None:
        for df in frames:
            path = getattr(df, "_staged_at", None)
            if path:
                hadoop = self.spark._jvm.org.apache.hadoop.fs
                p = hadoop.Path(path)
                p.getFileSystem(self.spark._jsparkSession.sessionState().newHadoopConf()).delete(p, True)


def bounded(df: DataFrame, limit: int = BROADCAST_ROWS) -> tuple[DataFrame, bool]:
    """``df`` with a broadcast hint if it has at most ``limit`` rows; else as it is, and False."""
    few = df.limit(limit + 1).count() <= limit
    return (F.broadcast(df) if few else df), few


def clean_columns(df: DataFrame, *names: str) -> DataFrame:
    """The named columns only, so that extra columns with clashing names never meet the operator's own."""
    return df.select(*[F.col(f"`{n}`") for n in names])


def salt_of(col: Column, n: int) -> Column:
    return F.pmod(F.xxhash64(col, F.lit(17)), F.lit(n)).cast("int")


def sorted_groups(batches, keys: int):
    """Lists of rows of equal first ``keys`` columns from sorted Arrow batches, as column lists."""
    rest = None
    for batch in batches:
        if rest is not None:
            batch = pa.Table.from_batches([rest, batch]).combine_chunks().to_batches()[0]
        n = batch.num_rows
        if n == 0:
            continue
        change = np.zeros(n - 1, bool)
        for c in range(keys):
            v = batch.column(c).to_numpy(zero_copy_only=False)
            change |= v[1:] != v[:-1]
        cuts = np.concatenate([[0], np.flatnonzero(change) + 1])
        for a, b in zip(cuts[:-1], cuts[1:], strict=True):
            yield batch.slice(a, b - a)
        rest = batch.slice(cuts[-1])
    if rest is not None and rest.num_rows:
        yield rest


def numbered(df: DataFrame, by: list[str], order: list[str], out: str, parts: int = 64, tie: tuple[str, ...] = ()) -> DataFrame:
    """0-based gapless number inside each ``by`` group in a fixed pseudo-random order, without a window over
    a whole group: rows go to ``parts`` buckets by hash of ``order``; a window numbers each (group, bucket)
    and a prefix sum over the bucket counts adds the offset.  Rows of equal ``order`` get numbers in a row, by ``tie``."""
    b = df.withColumn("_b", F.pmod(F.xxhash64(*order), F.lit(parts)).cast("int"))
    counts = b.groupBy(*by, "_b").agg(F.count(F.lit(1)).alias("_n"))
    before = Window.partitionBy(*by).orderBy("_b").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select(*by, "_b", F.coalesce(F.sum("_n").over(before), F.lit(0)).alias("_o"))
    local = Window.partitionBy(*by, "_b").orderBy(*order, *tie)
    ranked = b.withColumn("_r", F.row_number().over(local) - 1)
    cond = [ranked[c].eqNullSafe(offsets[c]) for c in by] + [ranked["_b"] == offsets["_b"]]
    joined = ranked.join(offsets, cond)
    return joined.select(*[ranked[c] for c in df.columns], (ranked["_r"] + offsets["_o"]).cast("long").alias(out))


def group_sizes(stages: Stages, rows: DataFrame, key: str, total: int) -> DataFrame:
    """The rows whose ``key`` (not null) is shared, with m, the number of rows that share it.  Keys of more than a 200th of
    the ``total`` rows, of which there are fewer than 200, are joined by broadcast, so that no task gets all rows of one."""
    sizes = stages.put(rows.where(F.col(key).isNotNull()).groupBy(key).agg(F.count(F.lit(1)).alias("m")).where("m > 1"))
    heavy = F.broadcast(sizes.where(F.col("m") > total / 200))
    rest = rows.join(heavy.select(key), key, "left_anti").join(sizes, key)
    return rows.join(heavy, key).unionByName(rest)


def components(stages: Stages, edges: DataFrame, a: str = "a", b: str = "b") -> DataFrame:
    """Connected components of an edge list: (id, component), component = least id that can be reached.

    Hash-min with a shortcut (each label is replaced by its own label) per round; rounds are written tables.
    Ids without an edge are not in the result.  Hot ids only meet in a minimum, which is combined before the shuffle.
    """
    one = edges.select(F.col(a).alias("u"), F.col(b).alias("v")).where(F.col("u") != F.col("v"))
    both = stages.put(one.unionByName(one.select(F.col("v").alias("u"), F.col("u").alias("v"))).distinct())
    lab = stages.put(both.groupBy("u").agg(F.least(F.col("u"), F.min("v")).alias("c")).withColumn("old", F.lit(None).cast("long")))
    while True:
        near = lab.select(F.col("u").alias("v"), F.col("c").alias("cv"))
        seen = both.join(near, "v").groupBy("u").agg(F.min("cv").alias("m"))
        nxt = lab.join(seen, "u").select("u", F.least("c", "m").alias("c"), F.col("c").alias("old"))
        nxt = stages.put(nxt)
        up = nxt.select(F.col("u").alias("c"), F.col("c").alias("top"))
        jumped = stages.put(nxt.join(up, "c").select("u", F.col("top").alias("c"), "old"))
        done = jumped.where("c <> old").limit(1).count() == 0
        stages.drop(lab, nxt)
        lab = jumped
        if done:
            break
    stages.drop(both)
    out = lab.select(F.col("u").alias("id"), F.col("c").alias("component"))
    out._staged_at = getattr(lab, "_staged_at", None)
    return out
