"""Balanced label propagation: documents of equal text move towards one shard, under exact quotas.

Law ``rows``: the shards' row counts are at most one apart.  Every document starts on the shard that the hash of its key and text
names, whatever its links.  Documents are linked through the group of their text (a document-to-group table in place of
all pairs).  Every round joins each linked document to its group's count of members by shard; the document asks to move
to the shard with most of its neighbours.  The asks are counted by (from, to), one small table, and cut until no shard would
get more than its quota with what leaves it in the same round; the asks admitted are the first of each (from, to), group by group.
Documents without links then fill the quotas exactly.  A group larger than half a quota (or ``PART`` rows) is propagated as several parts.

Nothing depends on how the table is cut into files or partitions: every order is one of hashes of key and text, and rows equal in
both are interchangeable.  Null texts have 0 bytes and form no group; empty texts are one group.  Ties go by a hash of
group and shard, so that no shard is preferred.  Null keys are allowed; repeated rows get a place each.  Extra columns
are not read.  DataFrame functions only; rounds are written tables.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import Stages, group_sizes, numbered

SHARDS, ROUNDS, PART = 24, 4, 500_000


def _quotas(total: int, shards: int) -> list[int]:
    return [total // shards + (i < total % shards) for i in range(shards)]


def _case(place: Column, values) -> Column:
    """values[place] as an expression; the list has one entry for each shard or pair of shards."""
    return F.element_at(F.array(*[F.lit(int(v)).cast("long") for v in values]), place.cast("int") + 1)


def flows(asked: np.ndarray, held: np.ndarray, quota: np.ndarray) -> np.ndarray:
    """At most ``asked`` moves from row to column, so that no column ends above its quota, or above what it held if that was more."""
    x = asked.astype(np.int64).copy()
    while True:
        room = np.maximum(0, quota - held + x.sum(axis=1))
        over = np.flatnonzero(x.sum(axis=0) > room)
        if not len(over):
            return x
        for j in over:
            x[:, j] = x[:, j] * room[j] // x[:, j].sum()


def _held(now: DataFrame, shards: int) -> np.ndarray:
    held = np.zeros(shards, np.int64)
    for r in now.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).collect():  # one row for each shard
        held[r["shard"]] = r["n"]
    return held


def _documents(stages: Stages, docs: DataFrame, text: str, key: str) -> tuple[DataFrame, int]:
    """(row, id, size, crc, g, h, k, o): g is the text's group, o the place in a pseudo-random order, ties by h and k."""
    t = F.col(f"`{text}`")
    rows = docs.select(
        F.monotonically_increasing_id().alias("row"), F.col(f"`{key}`").alias("id"), (F.coalesce(F.octet_length(t), F.lit(0)) + 8).cast("long").alias("size"),
        F.crc32(t.cast("binary")).alias("crc"), F.md5(t.cast("binary")).alias("g"),
    )
    rows = stages.put(rows.withColumn("h", F.xxhash64(F.col("id").isNull(), F.col("id"), F.col("g").isNull(), F.col("g"))))
    total = rows.count()
    # rows equal in key and text are numbered, in whatever order
    twins = numbered(group_sizes(stages, rows.select("row", "h"), "h", total).select("row", "h"), ["h"], ["row"], "k", max(64, total // 1_000_000))
    rows = rows.join(twins.select("row", "k"), "row", "left").withColumn("k", F.coalesce("k", F.lit(0)).cast("long"))
    return stages.put(rows.withColumn("o", F.xxhash64("h", "k"))), total


def _start(shards: int) -> Column:
    return F.pmod(F.xxhash64("o", F.lit(1)), F.lit(shards)).cast("int")


def cut_pairs(now: DataFrame) -> tuple[int, int]:
    """(pairs of linked documents in different shards, pairs of linked documents) of rows (g, shard)."""
    by = now.groupBy("g", "shard").agg(F.count(F.lit(1)).cast("double").alias("v")).groupBy("g").agg(F.sum("v").alias("m"), F.sum(F.col("v") * F.col("v")).alias("q"))
    r = by.agg(F.coalesce(F.sum((F.col("m") * F.col("m") - F.col("q")) / 2), F.lit(0.0)).alias("cut"), F.coalesce(F.sum(F.col("m") * (F.col("m") - 1) / 2), F.lit(0.0)).alias("all")).first()
    return int(r["cut"]), int(r["all"])


def propagate(stages: Stages, rows: DataFrame, total: int, shards: int = SHARDS, rounds: int = ROUNDS, trace: list | None = None) -> DataFrame:
    """(row, o, h, k, g, p, shard) of the linked documents after the rounds; ``trace`` gets ``cut_pairs`` before and after each."""
    quota = np.array(_quotas(total, shards))
    part = max(1, min(int(quota.min()) // 2, PART))
    parts = max(64, total // 1_000_000)  # buckets of a numbering
    linked = stages.put(group_sizes(stages, rows.select("row", "o", "h", "k", "g"), "g", total))
    # most groups are one part and need no numbering
    large = numbered(linked.where(F.col("m") > part).drop("m"), ["g"], ["o"], "at", parts, ("h", "k"))
    small = linked.where(F.col("m") <= part).drop("m").withColumn("p", F.lit(0).cast("long"))
    now = stages.put(small.unionByName(large.withColumn("p", F.expr(f"at div {part}")).drop("at")).withColumn("shard", _start(shards)))
    stages.drop(linked)
    if trace is not None:
        trace.append(cut_pairs(now))
    for _ in range(rounds):
        votes = now.groupBy("g", "p", "shard").agg(F.count(F.lit(1)).alias("v"))
        want = votes.groupBy("g", "p").agg(F.max_by("shard", F.struct(F.col("v"), F.xxhash64("g", "p", "shard"), F.col("shard"))).alias("to"))
        moving = stages.put(now.join(want, ["g", "p"]).where("shard <> to").select("row", "o", "h", "k", "g", "p", "shard", "to"))
        asked = np.zeros((shards, shards), np.int64)
        for r in moving.groupBy("shard", "to").agg(F.count(F.lit(1)).alias("n")).collect():  # at most one row for each pair of shards
            asked[r["shard"], r["to"]] = r["n"]
        admitted = flows(asked, _held(now, shards), quota)
        if not admitted.any():
            stages.drop(moving)
            break
        cell = F.col("shard") * shards + F.col("to")
        if (admitted == asked).all():
            accepted = moving.select("row", "to")
        else:
            ranked = numbered(moving, ["shard", "to"], ["g", "p"], "n", parts, ("o", "h", "k"))
            accepted = ranked.where(F.col("n") < _case(cell, admitted.ravel())).select("row", "to")
        nxt = stages.put(now.join(accepted, "row", "left").withColumn("shard", F.coalesce("to", "shard")).drop("to"))
        stages.drop(now, moving)
        now = nxt
        if trace is not None:
            trace.append(cut_pairs(now))
    return _fit(stages, now, quota, shards, parts)


def _fit(stages: Stages, now: DataFrame, quota: np.ndarray, shards: int, parts: int) -> DataFrame:
    """Where a shard is over its quota (the hash put more there than left), the last groups' rows go to shards with room."""
    if (_held(now, shards) <= quota).all():
        return now
    ranked = stages.put(numbered(now, ["shard"], ["g", "p"], "n", parts, ("o", "h", "k")))
    over = F.col("n") >= _case(F.col("shard"), quota)
    kept = ranked.where(~over).drop("n")
    moved = numbered(ranked.where(over).drop("n"), [], ["g", "p"], "n", parts, ("o", "h", "k"))
    return stages.put(kept.unionByName(moved.withColumn("shard", _first_with_room(quota - np.minimum(_held(now, shards), quota))).drop("n")))


def _first_with_room(room: np.ndarray) -> Column:
    """The shard of the row number n, if shards are filled one after the other."""
    ends = F.array(*[F.lit(int(b)).cast("long") for b in np.cumsum(room)])
    return F.size(F.filter(ends, lambda b: b <= F.col("n"))).cast("int")


def shard_documents(docs: DataFrame, text: str = "text", key: str = "doc_id", shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """(key, size, text_crc32, law, shard, slot, grown_shard, start_shard) for every row of ``docs``; start_shard is where the hash
    put it before the rounds (where a document without links ends, the quotas alone say)."""
    stages = Stages(docs.sparkSession, "sharding")
    rows, total = _documents(stages, docs, text, key)
    parts = max(64, total // 1_000_000)
    now = propagate(stages, rows, total, shards, rounds)
    room = np.array(_quotas(total, shards)) - _held(now, shards)
    free = numbered(rows.join(now.select("row"), "row", "left_anti").select("row", "o", "h", "k"), [], ["o"], "n", parts, ("h", "k"))
    filled = free.select("row", _first_with_room(room).alias("shard"))
    placed = stages.put(now.select("row", "shard").unionByName(filled))
    full = rows.join(placed, "row")
    slotted = numbered(full, ["shard"], ["o"], "slot", parts, ("h", "k"))
    return slotted.select(
        F.col("id").alias(key), "size", F.coalesce("crc", F.lit(0)).cast("long").alias("text_crc32"), F.lit("rows").alias("law"), F.col("shard").cast("int").alias("shard"), "slot",
        F.lit(None).cast("int").alias("grown_shard"), _start(shards).alias("start_shard"),
    )


def cut_by_round(docs: DataFrame, text: str = "text", key: str = "doc_id", shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """(round, cut, linked): pairs of linked documents in different shards before the rounds (0) and after each."""
    stages, trace = Stages(docs.sparkSession, "sharding"), []
    rows, total = _documents(stages, docs, text, key)
    propagate(stages, rows, total, shards, rounds, trace)
    return docs.sparkSession.createDataFrame([(i, *t) for i, t in enumerate(trace)], "round int, cut long, linked long")
