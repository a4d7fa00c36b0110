"""Benchmark decontamination by spaced-seed hashing.

Texts become arrays of token hashes (lower-cased runs of letters and digits).  A mask is a list of offsets: at every
position the tokens at these offsets are hashed and the others ignored, so a changed token between them does not
hide a passage.  Test items give a table of seeds; the hashes of every position of every training text are joined to
it.  Each hit names a diagonal (text position less item position), and along it the item is compared token by token.
A text is contaminated by an item if the tokens found, over all its diagonals, are at least ``min_overlap`` of the
item, or one diagonal alone holds ``max(long_run, 0.3 * item)`` of them or a run of ``RUN`` without a gap, however long the item.

Items shorter than the longest mask are also seeded whole, each by the mask of its own length only, so that any item of one
token or more can be found.
Null and empty texts and items without tokens match nothing.  Rows are told apart by number: every repeated row of a text has
results of its own, two texts under one key are never mixed, and null keys lose nothing; equal items under one key count once, unequal
ones apart.  DataFrame functions only.  The seeds are broadcast after their number was checked; past the bound they are joined by a
shuffle of (row, position, seed) and the arrays are fetched again from a written table, with the same result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import Stages, bounded

#: Offsets of the tokens each mask looks at.
MASKS = ((0, 1, 2, 4, 7, 9, 10), (0, 1, 3, 6, 8, 9, 10), (0, 1, 2, 6, 7, 8, 9))
SPAN = 11
#: Tokens in a row that are a copied passage of an item of any length.
RUN = 13


def token_hashes(text: Column) -> Column:
    tokens = F.split(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+")
    return F.transform(F.filter(tokens, lambda t: t != ""), lambda t: F.xxhash64(t))


def _seeds(hashes: str, pos: str, masks: list[tuple[int, ...]]) -> Column:
    """One hash for each mask, null where the mask would reach past the end."""
    made = []
    for number, mask in enumerate(masks):
        h = F.xxhash64(F.lit(number), *[F.get(hashes, F.col(pos) + o) for o in mask])
        made.append(F.when(F.col(pos) + (max(mask) + 1) <= F.size(hashes), h))
    return F.array(*made)


def _windows(df: DataFrame, hashes: str, masks: list[tuple[int, ...]]) -> DataFrame:
    at = df.where(F.size(hashes) > 0).withColumn("pos", F.explode(F.sequence(F.lit(0), F.size(hashes) - 1)))
    return at.withColumn("seed", F.explode(_seeds(hashes, "pos", masks))).where("seed is not null")


def find_leaks(docs: DataFrame, bench: DataFrame, text: str = "text", key: str = "doc_id", item_text: str = "text", item_key: str = "item_id", min_overlap: float = 0.6, long_run: int = 20, seed_limit: int = 2_000_000) -> DataFrame:
    """(key, item_key, n_hits, n_matched, item_tokens, overlap) for every contaminated pair."""
    d = docs.select(F.monotonically_increasing_id().alias("_r"), F.col(f"`{key}`").alias("_d"), token_hashes(F.col(f"`{text}`")).alias("h"))
    out = _leaks(d, bench, item_text, item_key, min_overlap, long_run, seed_limit)
    return out.select(F.col("_d").alias(key), F.col("_i").alias(item_key), "n_hits", "n_matched", "item_tokens", "overlap")


def _leaks(d: DataFrame, bench: DataFrame, item_text: str = "text", item_key: str = "item_id", min_overlap: float = 0.6, long_run: int = 20, seed_limit: int = 2_000_000) -> DataFrame:
    """(_r, _d, _i, measures) from rows (_r, _d, h) of texts."""
    items = bench.select(F.col(f"`{item_key}`").alias("_i"), token_hashes(F.col(f"`{item_text}`")).alias("g")).where(F.size("g") > 0).distinct()
    items = items.withColumn("_g", F.struct("_i", F.xxhash64("g").alias("x"), F.size("g").alias("n")))  # one text under one key
    short = sorted(r[0] for r in items.where(F.size("g") < SPAN).select(F.size("g")).distinct().collect())  # at most SPAN - 1 lengths
    masks = [*MASKS, *[tuple(range(n)) for n in short]]
    long_, whole = items.where(F.size("g") >= SPAN - 1), items.where(F.size("g") < SPAN)
    made = F.array(*[F.when(F.size("g") == n, F.xxhash64(F.lit(len(MASKS) + i), *[F.get("g", F.lit(o)) for o in range(n)])) for i, n in enumerate(short)])
    own = whole.withColumn("pos", F.lit(0)).withColumn("seed", F.explode(made.cast("array<bigint>"))).where("seed is not null")
    seeds = _windows(long_, "g", list(MASKS)).unionByName(own).select("seed", "_g", "g", F.col("pos").alias("at"))
    side, few = bounded(seeds, seed_limit // SPAN)
    if few:
        hits = _windows(d, "h", masks).join(side, "seed").select("_r", "_d", "_g", "h", "g", (F.col("pos") - F.col("at")).alias("diag"))
    else:
        d = Stages(d.sparkSession, "leaks").put(d)  # read twice, so its numbers must stay
        lines = _windows(d, "h", masks).select("_r", "pos", "seed").join(seeds.drop("g"), "seed").select("_r", "_g", (F.col("pos") - F.col("at")).alias("diag"))
        hits = lines.join(d, "_r").join(items.select("_g", "g"), "_g").select("_r", "_d", "_g", "h", "g", "diag")
    same = F.filter(F.sequence(F.lit(0), F.size("g") - 1), lambda j: F.get("h", F.col("diag") + j) == F.get("g", j))
    lines = hits.select("_r", "_d", "_g", "diag", F.size("g").alias("n"), same.alias("same")).groupBy("_r", "_d", "_g", "diag").agg(F.count(F.lit(1)).alias("hits"), F.first("n").alias("n"), F.first("same").alias("same"))
    blank = F.struct(F.lit(-2).alias("last"), F.lit(0).alias("run"), F.lit(0).alias("best"))

    def longer(a, j):
        run = F.when(j == a["last"] + 1, a["run"] + 1).otherwise(F.lit(1))
        return F.struct(j.alias("last"), run.alias("run"), F.greatest(a["best"], run).alias("best"))

    lines = lines.withColumn("run", F.aggregate("same", blank, longer, lambda a: a["best"]))
    pairs = lines.groupBy("_r", "_d", "_g").agg(
        F.sum("hits").alias("n_hits"), F.max("n").alias("item_tokens"), F.max(F.size("same")).alias("best"), F.max("run").alias("run"), F.size(F.array_distinct(F.flatten(F.collect_list("same")))).alias("n_matched")
    )
    out = pairs.withColumn("overlap", F.col("n_matched") / F.col("item_tokens"))
    out = out.where((F.col("overlap") >= min_overlap) | (F.col("run") >= RUN) | (F.col("best") >= F.greatest(F.lit(float(long_run)), 0.3 * F.col("item_tokens"))))
    return out.select("_r", "_d", F.col("_g._i").alias("_i"), "n_hits", "n_matched", "item_tokens", "overlap")


def decontaminated(docs: DataFrame, bench: DataFrame, text: str = "text", **how) -> DataFrame:
    """``docs`` without the contaminated rows; all columns stay.

    Whether a row is contaminated depends on its text alone, so the SHA-256 of such texts are found in one pass over ``docs`` and taken
    out in a second one: the rows are neither written once more nor dealt out, unless there are too many digests to broadcast."""
    own = F.unhex(F.sha2(docs[f"`{text}`"].cast("binary"), 256))
    d = docs.select(F.monotonically_increasing_id().alias("_r"), own.alias("_d"), token_hashes(docs[f"`{text}`"]).alias("h"))
    bad, _ = bounded(Stages(docs.sparkSession, "leaks").put(_leaks(d, bench, **how).select("_d").distinct()))
    return docs.join(bad, own == bad["_d"], "left_anti")
