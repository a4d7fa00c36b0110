"""Near-duplicate embeddings by NN-descent.

Equal vectors are one class.  Every class gets a list of its ``k`` nearest classes, started from the leaves of a few
random-hyperplane tables and refined by rounds of neighbours-of-neighbours: around every class, its neighbours and
those that list it are compared with each other, and what beats the end of a list enters it.  Only pairs with an
entry that is new since the last round are compared.  Lists whose last entry still reaches the threshold are
saturated: they are doubled (``grow`` times) and refined again.  Entries at or above the threshold are the links; their components
are then completed exactly (all pairs inside a component are compared, block against block, and only counted), so a list
that was too short loses no link.

The links found are audited.  Sampled classes are compared with all classes until ``LINKED`` of them have a link or the table
is through; links count once whatever the copies behind them, and so does every linked class.  While less than ``recall`` of
either is found, more tables with other hyperplanes are joined in and saturated lists grow further (``tries`` times).  If
that is not enough, or the sample met too few links to tell, all pairs are compared block by block.

Vectors that are null, empty, zero or hold null or non-finite components link with nothing (n_links 0, kept).  Vectors
of different length never link.  Repeated rows are copies of each other.  Cosines are computed in double precision; numbers that
are no 32-bit floats are kept as doubles, and scaled by powers of two before they are squared.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import Stages, arrow_rows, components, sorted_groups

THRESHOLD = 0.95
K, TABLES, ROUNDS, BLOCK = 10, 6, 4, 96
#: Classes that the audit compares with all classes at first; how many of them must have a link; and how many it tries for that.
AUDIT, LINKED, AUDIT_MOST = 256, 300, 65_536


def _matrix(column, kind: str = "f4") -> np.ndarray:
    """Rows of unit length, in double precision, from a binary column of numbers of numpy's ``kind``."""
    x = np.frombuffer(b"".join(column), kind).reshape(len(column), -1).astype(np.float64)
    if kind == "f8":  # by powers of two, so that squares neither overflow nor vanish
        x = np.ldexp(x, -np.frexp(np.abs(x).max(axis=1))[1][:, None])
    return x / np.sqrt(np.einsum("ij,ij->i", x, x))[:, None]


def _spread(df: DataFrame, key: str, member: str, block: int = BLOCK) -> DataFrame:
    """``df`` with a block number: keys of more than ``block`` rows are dealt to several blocks by the member's hash."""
    large = df.groupBy(key).agg(F.count(F.lit(1)).alias("_n")).where(F.col("_n") > block)
    out = df.join(large, key, "left")
    s = F.pmod(F.xxhash64(member, F.lit(5)), F.coalesce(F.expr(f"_n div {block}") + 1, F.lit(1))).cast("int")
    return out.withColumn("s", s).drop("_n")


def _compare(df: DataFrame, key: str, k: int, kind: str = "f4") -> DataFrame:
    """Rows (key, s, x, fresh, low, vec) to (v, u, sim): inside each block the best ``k`` of every ``x`` above ``low``."""
    rows = df.select(key, "s", "x", "fresh", "low", "vec").repartition(key, "s").sortWithinPartitions(key, "s")

    def run(batches):
        vs, us, sims, held = [], [], [], 0
        out = lambda: pa.RecordBatch.from_arrays([pa.array(np.concatenate(vs)), pa.array(np.concatenate(us)), pa.array(np.concatenate(sims))], names=["v", "u", "sim"])
        for g in sorted_groups(batches, 2):
            n = g.num_rows
            if n < 2:
                continue
            ids, fresh, low = (g.column(i).to_numpy(zero_copy_only=False) for i in (2, 3, 4))
            x = _matrix(g.column(5).to_pylist(), kind)
            for at in range(0, n, 512):  # a block that came out large is compared in strips
                sim = x[at : at + 512] @ x.T
                mine = ids[at : at + 512]
                good = (sim > low[at : at + 512, None]) & (fresh[at : at + 512, None] | fresh[None, :]) & (mine[:, None] != ids[None, :])
                if n > k + 1:
                    top = np.argpartition(np.where(good, -sim, 9.0), k, axis=1)[:, :k]
                    keep = np.zeros_like(good)
                    np.put_along_axis(keep, top, True, axis=1)
                    good &= keep
                i, j = np.nonzero(good)
                if len(i):
                    vs.append(mine[i]), us.append(ids[j]), sims.append(sim[i, j])
                    held += len(i)
            if held > 50_000:
                yield out()
                vs, us, sims, held = [], [], [], 0
        if held:
            yield out()

    return rows.mapInArrow(run, "v bigint, u bigint, sim double")


def _leaves(vecs: DataFrame, bits: int, tables: int, seed: int, kind: str = "f4") -> DataFrame:
    """(leaf, x, vec): each vector in one leaf of every table, a leaf being the signs against ``bits`` hyperplanes."""

    def run(batches):
        planes: dict[int, np.ndarray] = {}
        weights = 1 << np.arange(bits, dtype=np.int64)
        for batch in batches:
            ids, blobs = batch.column(0), batch.column(1).to_pylist()
            sizes = np.array([len(b) for b in blobs])
            for size in np.unique(sizes):
                at = np.flatnonzero(sizes == size)
                x = _matrix([blobs[i] for i in at], kind)
                if size not in planes:
                    planes[size] = np.random.default_rng([seed, int(size)]).standard_normal((x.shape[1], bits * tables))
                signs = (x @ planes[size] > 0).reshape(len(at), tables, bits)
                code = signs @ weights
                code = ((code * tables + np.arange(tables)) << 16) + int(size) // 4
                some, vec = ids.take(pa.array(at)), batch.column(1).take(pa.array(at))
                for t in range(tables):
                    yield pa.RecordBatch.from_arrays([pa.array(code[:, t]), some, vec], names=["leaf", "x", "vec"])

    return vecs.select("x", "vec").mapInArrow(run, "leaf bigint, x bigint, vec binary")


def leaf_bits(total: int) -> int:
    return min(24, max(2, int(np.ceil(np.log2(max(2.0, total / 24))))))


def tables_for(total: int, threshold: float, recall: float) -> int:
    """Tables after which a pair at ``threshold`` without common neighbours has met in a leaf with a chance of ``recall``."""
    meet = (1 - np.arccos(min(1.0, max(-1.0, threshold))) / np.pi) ** leaf_bits(total)
    return 1 if meet >= 1 else max(1, int(np.ceil(np.log(max(1e-9, 1 - recall)) / np.log(1 - meet))))


def _best(edges: DataFrame, size: DataFrame | None, k: int) -> DataFrame:
    """The best ``k`` entries of every list (or the list's own size), with low: what a newcomer must beat."""
    one = edges.groupBy("v", "u").agg(F.max("sim").alias("sim"), F.min("fresh").alias("fresh"))
    order = Window.partitionBy("v").orderBy(F.desc("sim"), "u")
    ranked = one.withColumn("r", F.row_number().over(order))
    if size is None:
        return ranked.where(F.col("r") <= k).drop("r")
    return ranked.join(size, "v", "left").where(F.col("r") <= F.coalesce("k", F.lit(k))).drop("r", "k")


def _round(stages: Stages, vecs: DataFrame, graph: DataFrame, size: DataFrame | None, k: int, kind: str = "f4") -> DataFrame:
    there = graph.select(F.col("v").alias("c"), F.col("u").alias("x"), "fresh")
    back = graph.select(F.col("u").alias("c"), F.col("v").alias("x"), "fresh")
    around = there.unionByName(back).groupBy("c", "x").agg(F.max("fresh").alias("fresh"))
    live = around.where("fresh").select("c").distinct()  # nothing new around the others
    ends = graph.groupBy("v").agg(F.min("sim").alias("sim"), F.count(F.lit(1)).alias("n"))
    if size is not None:
        ends = ends.join(size, "v", "left").withColumn("k", F.coalesce("k", F.lit(k)))
    else:
        ends = ends.withColumn("k", F.lit(k))
    ends = ends.select(F.col("v").alias("x"), F.when(F.col("n") >= F.col("k"), F.col("sim")).otherwise(F.lit(-2.0)).alias("low"))
    members = around.join(live, "c", "left_semi").join(vecs.join(ends, "x", "left").select("x", "vec", F.coalesce("low", F.lit(-2.0)).alias("low")), "x")
    found = _compare(_spread(members, "c", "x"), "c", 4 * k if size is not None else k, kind)
    old = graph.select("v", "u", "sim", F.lit(False).alias("fresh"))
    return stages.put(_best(old.unionByName(found.withColumn("fresh", F.lit(True))), size, k))


def neighbour_graph(stages: Stages, vecs: DataFrame, total: int, k: int = K, tables: int = TABLES, rounds: int = ROUNDS, grow: int = 2, threshold: float = THRESHOLD, seed: int = 1, start: DataFrame | None = None, kind: str = "f4") -> DataFrame:
    """(v, u, sim, fresh) lists of ``vecs`` (x, vec), refined from random tables and, if given, from ``start``."""
    bits = leaf_bits(total)
    leaf = _spread(_leaves(vecs, bits, tables, seed, kind), "leaf", "x").withColumn("fresh", F.lit(True)).withColumn("low", F.lit(-2.0))
    first = _compare(leaf, "leaf", k, kind).withColumn("fresh", F.lit(True))
    if start is not None:
        first = first.unionByName(start.withColumn("fresh", F.lit(False)))
    size = None
    if start is not None:
        size = stages.put(start.groupBy("v").agg(F.count(F.lit(1)).alias("k")).where(F.col("k") > k))  # lists that grew stay long
        size = size if size.limit(1).count() else None
    graph = stages.put(_best(first, size, k))
    for turn in range(rounds + grow):
        if turn >= rounds:
            full = graph.groupBy("v").agg(F.min("sim").alias("low"), F.count(F.lit(1)).alias("n")).where((F.col("low") >= threshold) & (F.col("n") >= k))
            longer = stages.put(full.select("v", (F.col("n") * 2).alias("k")))
            if longer.limit(1).count() == 0:
                break
            size = longer if size is None else stages.put(size.unionByName(longer).groupBy("v").agg(F.max("k").alias("k")))
            mark = graph.join(longer, "v", "left").select("v", "u", "sim", (F.col("fresh") | F.col("k").isNotNull()).alias("fresh"))
            nxt = _round(stages, vecs, mark, size, k, kind)
        else:
            nxt = _round(stages, vecs, graph, size, k, kind)
        stages.drop(graph)
        graph = nxt
        if turn < rounds and graph.where("fresh").count() < 0.002 * k * total:
            rounds = turn  # the lists hardly change any more; go on to the saturated ones
        if turn >= rounds + grow:
            break
    return graph


def complete(links: DataFrame, label: DataFrame, vecs: DataFrame, threshold: float = THRESHOLD, block: int = 256, kind: str = "f4") -> DataFrame:
    """(x, n, links): weight and number of all classes of x's component at or above the threshold, x left out; exact."""
    del links
    member = label.select(F.col("id").alias("x"), "component").join(vecs, "x")
    size = label.groupBy("component").agg(F.count(F.lit(1)).alias("m"))
    dealt = member.join(size, "component").withColumn("b", F.expr(f"(m div {block}) + 1").cast("int"))
    dealt = dealt.withColumn("mine", F.pmod(F.xxhash64("x", F.lit(3)), F.col("b")).cast("int"))
    each = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.col("b") - 1)))
    rows = each.select("component", F.least("mine", "other").alias("lo"), F.greatest("mine", "other").alias("hi"), "mine", "x", "w", "vec")
    rows = rows.repartition("component", "lo", "hi").sortWithinPartitions("component", "lo", "hi")

    def run(batches):
        ids, counts, links = [], [], []
        out = lambda: pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in (ids, counts, links)], names=["x", "n", "links"])
        for g in sorted_groups(batches, 3):
            side = g.column(3).to_numpy()
            lo, hi = g.column(1)[0].as_py(), g.column(2)[0].as_py()
            x, w, who = _matrix(g.column(6).to_pylist(), kind), g.column(5).to_numpy(), g.column(4).to_numpy()
            a, b = np.flatnonzero(side == lo), np.flatnonzero(side == hi)
            near = (x[a] @ x[b].T) >= threshold
            if lo == hi:
                np.fill_diagonal(near, False)
            else:
                ids.append(who[b]), counts.append(near.T @ w[a]), links.append(near.sum(axis=0))
            ids.append(who[a]), counts.append(near @ w[b]), links.append(near.sum(axis=1))
            if len(ids) > 2_000:
                yield out()
                ids, counts, links = [], [], []
        if ids:
            yield out()

    return rows.mapInArrow(run, "x bigint, n bigint, links bigint").groupBy("x").agg(F.sum("n").alias("n"), F.sum("links").alias("links"))


def _forest(near: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Pairs (row, column) of ``near`` that connect what all its pairs connect: at most one for every row and column."""
    rows, columns = [], []
    new_row, new_column = near.any(axis=1), near.any(axis=0)
    for first in np.flatnonzero(new_row):
        if not new_row[first]:
            continue
        new_row[first], ahead = False, [first]
        while ahead:
            i = ahead.pop()
            for j in np.flatnonzero(near[i] & new_column):
                rows.append(i), columns.append(j)
                new_column[j] = False
                more = np.flatnonzero(near[:, j] & new_row)
                rows.extend(more), columns.extend([j] * len(more))
                new_row[more] = False
                ahead.extend(more)
    return np.array(rows, np.int64), np.array(columns, np.int64)


def exact_links(vecs: DataFrame, total: int, threshold: float = THRESHOLD, block: int = 4096, kind: str = "f4") -> DataFrame:
    """(a, b): links that connect what all links of ``vecs`` connect.  All pairs are compared, block against block."""
    m = total // block + 1
    dealt = vecs.select("x", "vec", F.octet_length("vec").alias("size"), F.pmod(F.xxhash64("x", F.lit(7)), F.lit(m)).cast("int").alias("mine"))
    each = dealt.withColumn("other", F.explode(F.sequence(F.lit(0), F.lit(m - 1))))
    rows = each.select("size", F.least("mine", "other").alias("lo"), F.greatest("mine", "other").alias("hi"), "mine", "x", "vec")
    rows = rows.repartition("size", "lo", "hi").sortWithinPartitions("size", "lo", "hi")

    def run(batches):
        for g in sorted_groups(batches, 3):
            side, who = g.column(3).to_numpy(), g.column(4).to_numpy()
            lo, hi = g.column(1)[0].as_py(), g.column(2)[0].as_py()
            x = _matrix(g.column(5).to_pylist(), kind)
            a, b = np.flatnonzero(side == lo), np.flatnonzero(side == hi)
            near = np.zeros((len(a), len(b)), bool)
            for at in range(0, len(a), 512):
                near[at : at + 512] = x[a[at : at + 512]] @ x[b].T >= threshold
            if lo == hi:
                np.fill_diagonal(near, False)
            i, j = _forest(near)
            if len(i):
                yield pa.RecordBatch.from_arrays([pa.array(who[a[i]]), pa.array(who[b[j]])], names=["a", "b"])

    return rows.mapInArrow(run, "a bigint, b bigint")


def sample_links(vecs: DataFrame, total: int, threshold: float = THRESHOLD, sample: int = AUDIT, enough: int = LINKED, most: int = AUDIT_MOST, kind: str = "f4") -> tuple[dict[int, int], bool]:
    """Number of links of each sampled class that has one, by comparing it with all classes, and whether that can be relied on:
    ``enough`` classes with a link were met, or there are no more classes."""
    true: dict[int, int] = {}
    order = vecs.select("x", "vec").orderBy(F.xxhash64("x", F.lit(99)), "x")
    done, take = 0, sample
    while done < min(total, most) and len(true) < enough:
        picked = order.offset(done).limit(take).collect()
        blobs, who = [bytes(r["vec"]) for r in picked], np.array([r["x"] for r in picked])

        def run(batches, blobs=blobs, who=who):
            links = np.zeros(len(blobs), np.int64)
            sizes = np.array([len(b) for b in blobs])
            of = {int(s): _matrix([blobs[i] for i in np.flatnonzero(sizes == s)], kind) for s in np.unique(sizes)}
            for batch in batches:
                column, ids = batch.column(1).to_pylist(), batch.column(0).to_numpy()
                have = np.array([len(b) for b in column])
                for s, q in of.items():
                    at, mine = np.flatnonzero(have == s), np.flatnonzero(sizes == s)
                    for a in range(0, len(at), 1024):
                        some = at[a : a + 1024]
                        near = q @ _matrix([column[i] for i in some], kind).T >= threshold
                        near &= who[mine][:, None] != ids[some][None, :]
                        links[mine] += near.sum(axis=1)
            hit = np.flatnonzero(links)
            yield pa.RecordBatch.from_arrays([pa.array(who[hit]), pa.array(links[hit])], names=["x", "n"])

        for r in vecs.select("x", "vec").mapInArrow(run, "x bigint, n bigint").groupBy("x").agg(F.sum("n").alias("n")).collect():
            true[r["x"]] = r["n"]
        done, take = done + take, min(4 * take, 4096)
    return true, len(true) >= enough or done >= total


def audit(counted: DataFrame, true: dict[int, int]) -> float:
    """Share of the ``true`` links that ``counted`` (x, links) has, or their mean share by class if that is less."""
    if not true:
        return 1.0
    some = counted.sparkSession.createDataFrame([(int(x),) for x in true], "x bigint")
    got = {r["x"]: r["links"] for r in counted.join(F.broadcast(some), "x").select("x", "links").collect()}
    found = [(min(got.get(x, 0), n), n) for x, n in true.items()]
    return min(sum(f for f, _ in found) / sum(n for _, n in found), sum(f / n for f, n in found) / len(found))


def near_duplicate_vectors(rows: DataFrame, vector: str = "embedding", key: str = "vec_id", threshold: float = THRESHOLD, k: int = K, recall: float = 0.99, tries: int = 3) -> DataFrame:
    """(key, n_links long, component_id long, kept) for every row of ``rows``."""
    spark = rows.sparkSession
    arrow_rows(spark, 5_000)
    stages = Stages(spark, "embedding-dups")
    e = F.col(f"`{vector}`")
    # 32-bit floats are kept as they are; numbers that these cannot hold, as doubles
    kind, sql = ("f4", "float") if rows.select(e.alias("e")).schema["e"].dataType.simpleString() == "array<float>" else ("f8", "double")
    fine = e.isNotNull() & (F.size(e) > 0) & F.forall(e, lambda c: c.isNotNull() & ~F.isnan(c) & (F.abs(c) != F.lit(float("inf")))) & F.exists(e, lambda c: c != 0)
    ids = rows.select(F.col(f"`{key}`").cast("long").alias("id"), F.when(F.coalesce(fine, F.lit(False)), F.transform(e, lambda c: c.cast(sql) + F.lit(0.0).cast(sql))).alias("e"))

    def pack(batches):
        for batch in batches:
            col = batch.column(1)
            flat, offs = col.flatten().to_numpy(zero_copy_only=False).astype(kind), np.diff(col.offsets.to_numpy())
            ends = np.cumsum(offs)
            blobs = [flat[b - n : b].tobytes() for b, n in zip(ends, offs, strict=True)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(blobs, pa.binary())], names=["id", "vec"])

    packed = stages.put(ids.where("e is not null").mapInArrow(pack, "id bigint, vec binary"))
    classes = stages.put(packed.groupBy("vec").agg(F.min("id").alias("x"), F.count(F.lit(1)).alias("w")).select("x", "w", "vec"))
    total = classes.count()
    graph, label, counted = None, None, None
    true, known = sample_links(classes, total, threshold, kind=kind) if total > 1 else ({}, True)
    tables, met = max(TABLES, tables_for(total, threshold, recall)), total <= 1
    for turn in range(tries if known and not met else 0):
        graph = neighbour_graph(stages, classes.select("x", "vec"), total, k=k, tables=tables << turn, grow=2 * (turn + 1), threshold=threshold, seed=turn + 1, start=graph, kind=kind)
        links = stages.put(graph.where(F.col("sim") >= threshold).select(F.col("v").alias("a"), F.col("u").alias("b")))
        label = components(stages, links)
        counted = stages.put(complete(links, label, classes, threshold, kind=kind))
        met = audit(counted, true) >= recall
        if met:
            break
    if not met:
        links = stages.put(exact_links(classes, total, threshold, kind=kind))
        label = components(stages, links)
        counted = stages.put(complete(links, label, classes, threshold, kind=kind))
    of = classes.select("x", "w", "vec")
    if counted is not None:
        of = of.join(label.withColumnRenamed("id", "x"), "x", "left").join(counted, "x", "left")
        of = of.select("vec", (F.col("w") - 1 + F.coalesce("n", F.lit(0))).alias("n"), F.coalesce("component", "x").alias("c"))
    else:
        of = of.select("vec", (F.col("w") - 1).alias("n"), F.col("x").alias("c"))
    linked = packed.join(of, "vec").select("id", "n", "c")
    rest = ids.where("e is null").select("id", F.lit(0).cast("long").alias("n"), F.col("id").alias("c"))
    both = linked.unionByName(rest)
    return both.select(F.col("id").alias(key), F.col("n").cast("long").alias("n_links"), F.col("c").alias("component_id"), (F.col("c") == F.col("id")).alias("kept"))
