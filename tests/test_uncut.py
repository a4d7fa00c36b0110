"""Segments across chunks against one cone over the whole series."""

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from segstore import registry
from segstore.functions.bounds import ErrorBound
from segstore.operators.cone import compress_chunk
from segstore.operators.uncut import uncut_segments


def made_up():
    rnd = np.random.default_rng(5)
    n = 420
    ramps = np.arange(n) % 90 * 0.25
    walk = np.round(np.cumsum(rnd.normal(0, 0.4, n)), 3)
    spiked = np.where(rnd.random(n) < 0.1, 50.0, 0.0) + np.arange(n) * 0.5
    holes = walk.copy()
    holes[:70] = np.nan
    holes[rnd.random(n) < 0.2] = np.nan
    holes[200:270] = np.nan
    series = {"line": np.arange(n) * 0.5, "ramps": ramps, "walk": walk, "spiked": spiked, "holes": holes, "none": np.full(n, np.nan), "short": walk[:7], "noise": rnd.normal(0, 3, n), "mixed": np.where(np.arange(n) < 250, np.arange(n) * 0.5, walk)}
    return {k: (np.arange(len(v)) * (3 if k == "walk" else 1) + 11, v) for k, v in series.items()}


def test_segments_do_not_end_with_chunks(spark):
    bound, data = ErrorBound("abs", 0.5), made_up()
    rows = pd.concat([pd.DataFrame({"s": None if k == "ramps" else k, "pos": p, "v": v}) for k, (p, v) in data.items()])
    points = spark.createDataFrame(rows, "s string, pos long, v double").select("s", F.lit("v").alias("col"), "pos", "v")
    got = uncut_segments(points, ("s",), bound, chunk_len=64).toPandas()
    for k, (p, v) in data.items():
        seg, _ = compress_chunk(p, v, bound, 5)
        g = got[got["s"].isna() if k == "ramps" else got["s"] == k].sort_values("pos")
        for c in ("pos", "n", "a", "b", "lead"):
            assert g[c].tolist() == seg[c].tolist(), (k, c)


def test_cone_part_price_over_many_chunks(spark, tmp_path):
    """Three copies of 30,000 parts with shifted keys are two chunks: the segment at 65,000 goes on over the cut at 65,536."""
    n = 90_000
    spark.range(n).select(F.col("id").alias("p_partkey"), (900 + F.col("id") % 1000 / 10).alias("p_retailprice")).write.parquet(str(tmp_path / "part.parquet"))
    got = sorted(map(tuple, registry.QUERIES["cone_part_price"](spark, str(tmp_path)).collect()))
    assert got == [(k * 1000, 1000, 900.0, 0.10009765625) for k in range(90)]
