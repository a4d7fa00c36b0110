"""Near duplicates by a multi-index join on signatures of b-bit minima.

Every text becomes the set of its five-word shingles (64-bit hashes) and a signature of 64 minima of 16 bits each.  The
signature is split into 16 chunks of 4 minima.  Two signatures that differ in at most 31 minima differ in at most one
minimum of some chunk (pigeonhole), so each chunk is filed four times, each time without one of its minima: all pairs within
distance 31 meet under a key.  Pairs that meet are confirmed if their distance is at most 31, and then on their full sets, so no
link is wrong.  At a similarity of 0.75 the expected distance is 16; a larger one than 31 has a chance of about 2e-5 there, and
below 1e-8 from 0.8 on.

Large keys.  Texts with equal sets are one class from the start.  Under each key the classes are compared with the key's
pivot only: at first the class that meets the most others under all keys (copies meet their original more often than each
other), later one that is not yet in another's component, by one hash for all keys: keys of much the same classes take the same
pivot, and a pair that several keys ask for is one pair.  Confirmed links are joined to components, and keys whose classes are all
in one component are done.  What is left after the pivot rounds is compared without
a limit, in two steps.  Block against block, signatures of classes of different components show which classes have a
partner within the distance at all; only these get their full sets, and in their blocks every such pair is
confirmed on them.  A pair that meets under several keys is looked at under the first only.  Out of a block come links that connect
what all its links connect, at most one for each class, so nothing grows with the number of pairs.  A pair is skipped
only if both are already in one component, so the components are those of all links within the distance.

Every row is a document of its own: rows that share a doc_id, or have none, are told apart by an internal number.  Null and empty
texts, and texts without words, have an empty set, link with nothing and are kept.  Texts under five words are one
shingle.  Repeated rows form one class.  A component's id is the least doc_id of its rows (null if none has one), and a row
is kept if its doc_id is that.  The order of rows never matters, and extra columns are not read.
"""

from __future__ import annotations

from functools import lru_cache, reduce

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import Stages, arrow_rows, components, nothing_kept, small_broadcasts, sorted_groups

WORDS, MINIMA, CHUNK = 5, 64, 4
PERCENT = 75
#: Greatest distance (of 64 minima) of a pair that is confirmed; the pigeonhole argument covers it.
DISTANCE = 31
_MEMORY = 400_000


class _Hashes(dict):
    """word -> 64-bit hash, emptied when full."""

    def __missing__(self, word: bytes) -> int:
        if len(self) >= _MEMORY:
            self.clear()
        h = self[word] = xxhash.xxh3_64_intdigest(word)
        return h


def shingle_set(text: bytes | None, known: _Hashes, words: int = WORDS) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the shingles of a UTF-8 text; A-Z lowered, words cut at ASCII white space."""
    parts = text.lower().split() if text else []  # bytes.lower and bytes.split know ASCII only, as asked for
    if not parts:
        return np.empty(0, np.uint64)
    h = np.fromiter(map(known.__getitem__, parts), np.uint64, len(parts))
    span = min(words, len(h))
    s = h[: len(h) - span + 1].copy()
    if len(h) < words:
        s ^= np.uint64(len(h))
    for j in range(1, span):
        s ^= s >> np.uint64(32)
        s *= np.uint64(0x9E3779B97F4A7C15)
        s += h[j : len(h) - span + 1 + j]
    s ^= s >> np.uint64(29)
    s *= np.uint64(0xBF58476D1CE4E5B9)
    s ^= s >> np.uint64(32)
    return np.unique(s)


@lru_cache(maxsize=4)
def _family(n: int) -> tuple[np.ndarray, np.ndarray]:
    rng = np.random.default_rng(20240607)
    return rng.integers(0, 2**32, (n, 1), dtype=np.uint32), rng.integers(0, 2**32, (n, 1), dtype=np.uint32) | np.uint32(1)


def minima(shingles: np.ndarray, n: int = MINIMA) -> np.ndarray:
    flip, factor = _family(n)
    low = np.full(n, 0xFFFFFFFF, np.uint32)
    x = (shingles >> np.uint64(32)).astype(np.uint32)
    for i in range(0, len(x), 2048):
        v = x[None, i : i + 2048] ^ flip
        v *= factor
        v ^= v >> np.uint32(15)
        np.minimum(low, v.min(axis=1), out=low)
    return low


def signature(low: np.ndarray) -> np.ndarray:
    """The low 16 bits of each minimum, four to a 64-bit number: one number is one chunk."""
    return (low & np.uint32(0xFFFF)).astype("<u2").view("<i8")


def sketch(docs: DataFrame, text: str = "text", key: str = "doc_id", words: int = WORDS) -> DataFrame:
    """(row, id, n_shingles, set_hash, sig); the last two null for an empty set.  To be written before it is read twice."""
    arrow_rows(docs.sparkSession)
    picked = docs.select(F.monotonically_increasing_id().alias("row"), F.col(f"`{key}`").cast("long").alias("id"), F.col(f"`{text}`").cast("binary").alias("t"))

    def run(batches):
        nothing_kept()
        known = _Hashes()
        for batch in batches:
            n, sets, sigs = [], [], []
            for t in batch.column(2):
                s = shingle_set(t.as_py(), known, words)
                n.append(len(s))
                sets.append(xxhash.xxh3_128_digest(s.tobytes()) if len(s) else None)
                sigs.append(signature(minima(s)) if len(s) else None)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(n, pa.int64()), pa.array(sets, pa.binary()), pa.array(sigs, pa.list_(pa.int64()))], names=["row", "id", "n_shingles", "set_hash", "sig"])

    return picked.mapInArrow(run, "row bigint, id bigint, n_shingles bigint, set_hash binary, sig array<bigint>")


def filed_under(classes: DataFrame) -> DataFrame:
    """(k, ij, rep): every chunk i without its minimum j."""
    keys = []
    for i in range(MINIMA // CHUNK):
        for j in range(CHUNK):
            rest = ((1 << 64) - 1) ^ (0xFFFF << 16 * j)
            keys.append(F.xxhash64(F.lit(i * CHUNK + j), F.get("sig", F.lit(i)).bitwiseAND(F.lit(rest - (1 << 64) if rest >> 63 else rest))))
    return classes.select("rep", F.posexplode(F.array(*keys)).alias("ij", "k"))


def _lanes(column) -> np.ndarray:
    flat = column.flatten().to_numpy().astype("<i8")
    return flat.view("<u2").reshape(len(column), -1)


def dealt(rows: DataFrame, block: int) -> DataFrame:
    """``rows`` (k, rep, ...) with lo, hi and mine: a key of more than ``block`` rows is dealt to several parts by hash, and every
    two parts meet in a group of their own."""
    size = rows.groupBy("k").agg(F.count(F.lit(1)).alias("m"))
    each = rows.join(size, "k").withColumn("b", F.expr(f"m div {block} + 1").cast("int")).drop("m")
    each = each.withColumn("mine", F.pmod(F.xxhash64("rep", F.lit(3)), F.col("b")).cast("int"))
    each = each.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("b") - 1)))
    return each.withColumns({"lo": F.least("mine", "other"), "hi": F.greatest("mine", "other")}).drop("b", "other")


def _candidates(g: pa.RecordBatch, at: dict[str, int]):
    """Strips (left, right, pairs) of one group: rows of ``g`` and a matrix of those that meet here first, are of different
    components and have sizes and a distance that allow the similarity."""
    lo, hi, ij = (g.column(at[c])[0].as_py() for c in ("lo", "hi", "ij"))
    mine, rep, c, n = (g.column(at[x]).to_numpy() for x in ("mine", "rep", "c", "n"))
    if c.min() == c.max():
        return
    sig = _lanes(g.column(at["sig"]))
    left, right = np.flatnonzero(mine == lo), np.flatnonzero(mine == hi)
    chunk, lane = divmod(ij, CHUNK)
    for start in range(0, len(left), 64):
        x = left[start : start + 64]
        far = sig[x][:, None, :] != sig[right][None, :, :]
        ok = (c[x][:, None] != c[right][None, :]) & (far.sum(axis=2) <= DISTANCE)
        ok &= 100 * np.minimum(n[x][:, None], n[right][None, :]) >= PERCENT * np.maximum(n[x][:, None], n[right][None, :])
        ok &= rep[x][:, None] < rep[right][None, :] if lo == hi else rep[x][:, None] != rep[right][None, :]
        i, j = np.nonzero(ok)
        if len(i):
            parts = far[i, j].reshape(len(i), -1, CHUNK)
            first = (parts.sum(axis=2) <= 1).argmax(axis=1)
            good = (first == chunk) & (parts[np.arange(len(i)), first].argmax(axis=1) == lane)
            ok[i[~good], j[~good]] = False
            if good.any():
                yield x, right, ok


_GROUP = ("k", "lo", "hi", "mine", "ij", "rep", "c", "n", "sig")


def near_members(rows: DataFrame, block: int = 2048) -> DataFrame:
    """(k, lo, hi, mine, ij, rep, c, n, sig) of the rows (k, ij, rep, c, n, sig) that have a pair to confirm in their group."""
    each = dealt(rows, block).select(*_GROUP).repartition("k", "lo", "hi").sortWithinPartitions("k", "lo", "hi")
    at = {c: i for i, c in enumerate(_GROUP)}

    def run(batches):
        for g in sorted_groups(batches, 3):
            with_pair = np.zeros(g.num_rows, bool)
            for x, right, ok in _candidates(g, at):
                with_pair[x[ok.any(axis=1)]] = True
                with_pair[right[ok.any(axis=0)]] = True
            if with_pair.any():
                yield g.filter(pa.array(with_pair))

    return each.mapInArrow(run, each.schema)


def _common(sets: list[np.ndarray], x: np.ndarray, right: np.ndarray) -> np.ndarray:
    """Sizes of the intersections of sets ``x`` with sets ``right``, by lists of the members that hold each shingle."""
    values = np.concatenate([sets[j] for j in right])
    owner = np.repeat(np.arange(len(right)), [len(sets[j]) for j in right])
    order = np.argsort(values, kind="stable")
    values, owner = values[order], owner[order]
    out = np.zeros((len(x), len(right)), np.int64)
    for row, i in enumerate(x):
        a, b = np.searchsorted(values, sets[i], "left"), np.searchsorted(values, sets[i], "right")
        length = b - a
        ends = np.cumsum(length)
        if len(ends) and ends[-1]:
            out[row] = np.bincount(owner[np.arange(ends[-1]) + np.repeat(a - (ends - length), length)], minlength=len(right))
    return out


def links_of_blocks(members: DataFrame, texts: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """(a, b): links that connect what all links inside each group of ``members`` connect; ``texts`` is (id, t)."""
    each = members.join(texts.select(F.col("id").alias("rep"), "t"), "rep").select(*_GROUP, "t")
    each = each.repartition("k", "lo", "hi").sortWithinPartitions("k", "lo", "hi")
    at = {c: i for i, c in enumerate(_GROUP)}

    def run(batches):
        known = _Hashes()
        for g in sorted_groups(batches, 3):
            sets, top = None, np.arange(g.num_rows)
            a, b = [], []
            for x, right, ok in _candidates(g, at):
                if sets is None:
                    sets, rep = [shingle_set(t.as_py(), known, words) for t in g.column(len(_GROUP))], g.column(at["rep"]).to_numpy()
                    size = np.array([len(s) for s in sets])
                rows = x[ok.any(axis=1)]
                ok = ok[ok.any(axis=1)]
                common = _common(sets, rows, right)
                ok &= 100 * common >= percent * (size[rows][:, None] + size[right][None, :] - common)
                for i, j in zip(*np.nonzero(ok), strict=True):
                    u, v = _root(top, rows[i]), _root(top, right[j])
                    if u != v:  # what is connected already needs no further link
                        top[u] = v
                        a.append(rep[rows[i]]), b.append(rep[right[j]])
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(np.minimum(a, b)), pa.array(np.maximum(a, b))], names=["a", "b"])

    return each.mapInArrow(run, "a bigint, b bigint")


def _root(top: np.ndarray, i: int) -> int:
    while top[i] != i:
        top[i] = top[top[i]]
        i = top[i]
    return i


def within_distance(pairs: DataFrame, about: DataFrame) -> DataFrame:
    """Of ``pairs`` (a, b) those whose sizes and signatures allow the similarity; ``about`` is (rep, n, sig)."""
    x = about.select(F.col("rep").alias("a"), F.col("n").alias("na"), F.col("sig").alias("sa"))
    y = about.select(F.col("rep").alias("b"), F.col("n").alias("nb"), F.col("sig").alias("sb"))
    both = pairs.join(x, "a").join(y, "b").where(F.lit(100) * F.least("na", "nb") >= F.lit(PERCENT) * F.greatest("na", "nb")).select("a", "b", "sa", "sb")

    def run(batches):
        for batch in batches:
            near = (_lanes(batch.column(2)) != _lanes(batch.column(3))).sum(axis=1) <= DISTANCE if batch.num_rows else np.zeros(0, bool)
            mask = pa.array(near)
            yield pa.RecordBatch.from_arrays([batch.column(0).filter(mask), batch.column(1).filter(mask)], names=["a", "b"])

    return both.mapInArrow(run, "a bigint, b bigint")


def confirm(pairs: DataFrame, texts: DataFrame, words: int = WORDS, percent: int = PERCENT) -> DataFrame:
    """Of ``pairs`` (a, b) those whose shingle sets have ``100 * common >= percent * union``; ``texts`` is (id, t)."""
    joined = pairs.join(texts.select(F.col("id").alias("b"), F.col("t").alias("tb")), "b").join(texts.select(F.col("id").alias("a"), F.col("t").alias("ta")), "a").select("a", "b", "ta", "tb")

    def run(batches):
        known, last, sa = _Hashes(), None, None
        for batch in batches:
            ok_a, ok_b = [], []
            for i, (a, b) in enumerate(zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True)):
                if a != last:  # rows come sorted by ``a`` from the join, so a set that many pairs share is made once
                    last, sa = a, shingle_set(batch.column(2)[i].as_py(), known, words)
                sb = shingle_set(batch.column(3)[i].as_py(), known, words)
                common = len(np.intersect1d(sa, sb, assume_unique=True))
                if 100 * common >= percent * (len(sa) + len(sb) - common):
                    ok_a.append(a), ok_b.append(b)
            yield pa.RecordBatch.from_arrays([pa.array(ok_a, pa.int64()), pa.array(ok_b, pa.int64())], names=["a", "b"])

    return joined.mapInArrow(run, "a bigint, b bigint")


def _with_pivot(rows: DataFrame, first: bool) -> DataFrame:
    """(k, ij, rep, d, c) with p and cp, the pivot of the key and its component; keys of one component are left out."""
    rank = F.struct(F.col("d"), -F.col("rep")) if first else F.struct((F.col("c") == F.col("rep")).cast("int"), F.xxhash64("rep"))
    best = F.max_by(F.struct("rep", "c"), rank)
    top = rows.groupBy("k").agg(F.min("c").alias("lo"), F.max("c").alias("hi"), best.alias("b")).where("lo < hi").select("k", F.col("b.rep").alias("p"), F.col("b.c").alias("cp"))
    return rows.join(top, "k").select("k", "ij", "rep", "d", "p", "c", "cp")


def labelled(stages: Stages, docs: DataFrame, text: str = "text", key: str = "doc_id", words: int = WORDS, percent: int = PERCENT, pivot_rounds: int = 3) -> DataFrame:
    """(row, id, n_shingles, c): c is the component's number, the same for all rows of a component and for no others."""
    small_broadcasts(stages.spark)
    made = stages.put(sketch(docs, text, key, words))
    classes = made.where("set_hash is not null").groupBy("set_hash").agg(F.min("row").alias("rep"), F.first("sig").alias("sig"), F.first("n_shingles").alias("n"))
    classes = stages.put(classes)
    filed = filed_under(classes)
    # keys of two classes or more; the others can pair with nothing
    shared = filed.groupBy("k").agg(F.count(F.lit(1)).alias("m")).where("m > 1")
    met_under = stages.put(filed.join(shared, "k"))
    # how many classes each class meets: what others were copied from meets more than its copies do
    meets = stages.put(met_under.groupBy("rep").agg(F.sum(F.col("m") - 1).alias("d")))
    ranked = met_under.select("k", "ij", "rep").join(meets, "rep")
    rows = stages.put(_with_pivot(ranked.withColumn("c", F.col("rep")), True))
    stages.drop(met_under)
    about = stages.put(meets.select("rep").join(classes.select("rep", "n", "sig"), "rep"))
    numbered = docs.select(F.monotonically_increasing_id().alias("id"), F.col(f"`{text}`").cast("binary").alias("t"))
    texts = stages.put(meets.select(F.col("rep").alias("id")).join(numbered, "id"))
    links, tested, label = [], [], None
    for turn in range(pivot_rounds + 1):
        if turn < pivot_rounds:
            met = rows.where("rep <> p and c <> cp").select(F.least("p", "rep").alias("a"), F.greatest("p", "rep").alias("b")).distinct()
            pairs = within_distance(met, about)
            for before in tested:
                pairs = pairs.join(before, ["a", "b"], "left_anti")
            pairs = stages.put(pairs)
            tested.append(pairs)
            links.append(stages.put(confirm(pairs, texts, words, percent)))
        else:
            members = stages.put(near_members(rows.join(about, "rep").select("k", "ij", "rep", "c", "n", "sig")))
            links.append(stages.put(links_of_blocks(members, texts, words, percent)))
            stages.drop(members)
        if links[-1].limit(1).count():
            stages.drop(label)
            label = components(stages, reduce(DataFrame.unionByName, links))
        if turn == pivot_rounds:
            break
        # the pivot leaves; a class linked to it stays, for it may link others to the component
        cur = rows.where("rep <> p").select("k", "ij", "rep", "d")
        if label is not None:
            cur = cur.join(label.withColumnRenamed("id", "rep"), "rep", "left").select("k", "ij", "rep", "d", F.coalesce("component", "rep").alias("c"))
        else:
            cur = cur.withColumn("c", F.col("rep"))
        nxt = stages.put(_with_pivot(cur, False))
        stages.drop(rows)
        rows = nxt
        if rows.limit(1).count() == 0:
            break
    stages.drop(rows, meets, about, texts, *tested, *links)
    of_class = classes.select("set_hash", "rep")
    if label is not None:
        of_class = of_class.join(label.withColumnRenamed("id", "rep"), "rep", "left").select("set_hash", F.coalesce("component", "rep").alias("c"))
    else:
        of_class = of_class.select("set_hash", F.col("rep").alias("c"))
    ids = made.select("row", "id", "n_shingles", "set_hash").join(of_class, "set_hash", "left")
    return ids.select("row", "id", "n_shingles", F.coalesce("c", "row").alias("c"))


def near_duplicates(docs: DataFrame, text: str = "text", key: str = "doc_id", words: int = WORDS, percent: int = PERCENT, pivot_rounds: int = 3) -> DataFrame:
    """(key, n_shingles long, component_id, kept) for every row of ``docs``; see the module's text."""
    rows = labelled(Stages(docs.sparkSession, "near-dups"), docs, text, key, words, percent, pivot_rounds)
    least = rows.groupBy("c").agg(F.min("id").alias("component_id"))
    return rows.join(least, "c").select(F.col("id").alias(key), "n_shingles", "component_id", F.col("id").eqNullSafe(F.col("component_id")).alias("kept"))


def deduplicated(docs: DataFrame, text: str = "text", key: str = "doc_id", **how) -> DataFrame:
    """``docs`` with one row of each component: that of the least doc_id, and of rows that share it the first; all columns stay."""
    stages = Stages(docs.sparkSession, "near-dups")
    numbered = stages.put(docs.select(F.struct(*[F.col(f"`{c}`") for c in docs.columns]).alias("doc"), F.monotonically_increasing_id().alias("number")))
    rows = labelled(stages, numbered.select("number", F.col("doc")[text].alias("t"), F.col("doc")[key].alias("k")), "t", "number", **how)
    best = rows.select(F.col("id").alias("number"), "c").join(numbered.select("number", F.col("doc")[key].alias("k")), "number")
    best = best.groupBy("c").agg(F.min(F.struct(F.col("k").isNull(), F.col("k"), F.col("number")))["number"].alias("number"))
    return numbered.join(best.select("number"), "number", "left_semi").select("doc.*")
