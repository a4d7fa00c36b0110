"""Segments of whole series, as one cone over all points makes them, computed chunk by chunk.

Every chunk is compressed by itself first.  Only its last segment depends on what follows: its cone is run on into the next chunk
from the few points that it needs, and ends where it comes to an anchor that this chunk's own run had too, for from one anchor on both
are the same.  Where it meets none, the chunk's own segments go and the cone is run on into the chunk after.  All chunks
are done at once in the first round; each further round runs every series on by one chunk, from the first that was not met.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.bounds import ROUNDERS, ErrorBound
from .codec import CHUNK_LEN, written
from .cone import grow_until, needed_of, ranges

_POINTS = pa.list_(pa.struct([("pos", pa.int64()), ("lo", pa.float64()), ("hi", pa.float64()), ("a", pa.float64())]))
_OPEN = pa.struct([("pos", pa.int64()), ("a", pa.float64()), ("b", pa.float64())])
#: What a run over a chunk gives: segments that ended, the open one, the points it needs, and the anchor met (then none is open).
_RUN = "closed array<struct<pos:bigint,a:double,b:double>>, open struct<pos:bigint,a:double,b:double>, needed array<struct<pos:bigint,lo:double,hi:double,a:double>>, met bigint"


def _run_on(pos, lo, hi, anchor, min_len: int, rounder, known: set[int]) -> dict:
    segments, outliers, end = grow_until(pos.tolist(), lo.tolist(), hi.tolist(), anchor.tolist(), min_len, rounder, known)
    rows = [{"pos": int(pos[s]), "a": float(anchor[s]), "b": float(b)} for s, b in segments]
    if end < len(pos) or not rows:
        return {"closed": rows, "open": None, "needed": None, "met": int(pos[end]) if end < len(pos) else None}
    at = needed_of(pos, lo, hi, anchor, segments[-1][0], outliers, min_len)
    needed = [{"pos": int(pos[i]), "lo": float(lo[i]), "hi": float(hi[i]), "a": float(anchor[i])} for i in at]
    return {"closed": rows[:-1], "open": rows[-1], "needed": needed, "met": None}


def _row(rows: pa.Table, keys: list[str], key, made: dict, **more) -> pa.Table:
    columns = {k: pa.array([x.as_py()], rows.schema.field(k).type) for k, x in zip(keys, key, strict=True)}
    columns |= {"closed": pa.array([made["closed"]], pa.list_(_OPEN)), "open": pa.array([made["open"]], _OPEN), "needed": pa.array([made["needed"]], _POINTS), "met": pa.array([made["met"]], pa.int64())}
    return pa.table(columns | more)


def uncut_segments(points: DataFrame, tags: tuple[str, ...], bound: ErrorBound, min_len: int = 5, slope: str = "bf16", chunk_len: int = CHUNK_LEN) -> DataFrame:
    """(tags, col, pos, n, a, b, lead) of ``points`` (tags, col, pos, v): segments do not end with a chunk."""
    chunked = points.select(*tags, "col", F.expr(f"pos div {chunk_len}").alias("chunk"), "pos", "v")
    series, keys, rounder = [*tags, "col"], [*tags, "col", "chunk"], ROUNDERS[slope]
    types = {f.name: f.dataType.simpleString() for f in chunked.schema.fields}
    key_types = ", ".join(f"`{k}` {types[k]}" for k in keys)

    def read(rows: pa.Table):
        return ranges(rows.column("pos").to_numpy(), rows.column("v").to_numpy(zero_copy_only=False).astype(float), bound)

    def alone(key, rows):
        pos, _, finite, lo, hi, first, usable = read(rows)
        made = _run_on(pos[usable], lo[usable], hi[usable], first[usable], min_len, rounder, set())
        value = float(first[0]) if finite[0] and np.isfinite(first[0]) else 0.0
        return _row(rows, keys, key, made, begin=pa.array([int(pos[0])], pa.int64()), end=pa.array([int(pos[-1]) + 1], pa.int64()), value=pa.array([value]))

    def on(key, rows, given):
        if not given.num_rows:
            return _row(rows, keys, key, {"closed": [], "open": None, "needed": None, "met": None}).slice(0, 0)
        pos, _, _, lo, hi, first, usable = read(rows)
        needed, anchors = given.column("needed")[0].as_py(), set(given.column("anchors")[0].as_py())
        before = [np.array([p[f] for p in needed], kind) for f, kind in (("pos", np.int64), ("lo", float), ("hi", float), ("a", float))]
        known = {len(needed) + i for i, p in enumerate(pos[usable].tolist()) if p in anchors}
        made = _run_on(*(np.concatenate([b, x[usable]]) for b, x in zip(before, (pos, lo, hi, first), strict=True)), min_len, rounder, known)
        return _row(rows, keys, key, made)

    def same(left: DataFrame, right: DataFrame, names: list[str]):
        return [left[k].eqNullSafe(right[f"_{k}"]) for k in names]

    def named(df: DataFrame, names: list[str]) -> DataFrame:
        return df.withColumnsRenamed({k: f"_{k}" for k in names})

    def run_on(pending: DataFrame) -> DataFrame:
        marked = named(pending.select(*keys), keys)
        some = chunked.join(marked, same(chunked, marked, keys), "left_semi")
        return written(some.groupBy(*keys).cogroup(pending.groupBy(*keys)).applyInArrow(on, f"{key_types}, {_RUN}"), "run-on")

    own = written(chunked.groupBy(*keys).applyInArrow(alone, f"{key_types}, {_RUN}, begin bigint, end bigint, value double"), "chunks")
    # chunks without a point that can be an anchor change no cone
    order = Window.partitionBy(*series).orderBy("chunk")
    anchors = F.concat(F.col("closed.pos"), F.array("open.pos"))
    chain = own.where("open is not null").select("*", F.lead(F.struct("chunk", anchors.alias("anchors"))).over(order).alias("next"), (F.row_number().over(order) == 1).alias("is_first"))
    chain = written(chain, "chain")
    pending = chain.where("next is not null").select(*series, F.col("next.chunk").alias("chunk"), "needed", F.col("next.anchors").alias("anchors"))
    runs = run_on(pending)
    follow = named(chain.where("next is not null").select(*keys, "next"), keys)
    done = None
    while True:
        # what was run on from a chunk whose own segments go does not count: the first chunk not met comes first
        unmet = runs.where("met is null").groupBy(*series).agg(F.min_by(F.struct("chunk", "needed"), "chunk").alias("u"))
        if done is not None:
            late = named(done, series)
            r = runs.join(late, same(runs, late, series), "left")
            unmet = r.where("met is null and (at is null or chunk >= at)").groupBy(*[runs[k] for k in series]).agg(F.min_by(F.struct(runs["chunk"], runs["needed"]), runs["chunk"]).alias("u"))
        unmet = unmet.select(*series, F.col("u.chunk").alias("chunk"), F.col("u.needed").alias("needed"))
        pending = written(unmet.join(follow, same(unmet, follow, keys)).select(*series, F.col("next.chunk").alias("chunk"), "needed", F.col("next.anchors").alias("anchors")), "pending")
        if pending.limit(1).count() == 0:
            break
        new = run_on(pending)
        over = named(pending.select(*keys), keys)
        runs = written(runs.join(over, same(runs, over, keys), "left_anti").unionByName(new), "runs")
        now = pending.select(*series, F.col("chunk").alias("at"))
        done = written((now if done is None else now.unionByName(done)).groupBy(*series).agg(F.max("at").alias("at")), "done")

    last = own.groupBy(*series).agg(F.max("end").alias("end"), F.min_by(F.struct("begin", "value"), "chunk").alias("first"))
    came = named(runs.select(*keys, F.lit(True).alias("came"), F.col("met").alias("met_at"), F.col("open").alias("passed")), keys)
    held = chain.join(came, same(chain, came, keys), "left")
    own_rows = held.select(*series, "met_at", "is_first", F.explode("closed").alias("_seg")).where("is_first or _seg.pos >= met_at").select(*series, "_seg.*")
    run_rows = runs.select(*series, F.explode("closed").alias("_seg")).select(*series, "_seg.*")
    tail = held.where("next is null").select(*series, F.when(F.expr("came and met_at is null"), F.col("passed")).otherwise(F.col("open")).alias("_seg")).select(*series, "_seg.*")
    rows = own_rows.unionByName(run_rows).unionByName(tail).withColumn("lead", F.lit(False))
    # points before the first anchor hang on a flat segment
    starts = named(rows.groupBy(*series).agg(F.min("pos").alias("start")), series)
    flat = last.join(starts, same(last, starts, series), "left").where("start is null or start > first.begin")
    rows = rows.unionByName(flat.select(*series, F.col("first.begin").alias("pos"), F.col("first.value").alias("a"), F.lit(0.0).alias("b"), F.lit(True).alias("lead")))
    # a segment ends where the next one begins, which may be chunks further: its first point says where that is
    rows = written(rows.withColumn("chunk", F.expr(f"pos div {chunk_len}")), "segments")
    after = rows.groupBy(*keys).agg(F.min("pos").alias("pos")).select(*keys, F.lead("pos").over(order).alias("after"))
    after, ends = named(after, keys), named(last.select(*series, "end"), series)
    rows = rows.withColumn("then", F.lead("pos").over(Window.partitionBy(*keys).orderBy("pos")))
    rows = rows.join(after, same(rows, after, keys)).select(*series, "pos", "a", "b", "lead", F.coalesce("then", "after").alias("until"))
    rows = rows.join(ends, same(rows, ends, series))
    return rows.select(*series, "pos", (F.coalesce("until", "end") - F.col("pos")).cast("int").alias("n"), "a", "b", "lead")
