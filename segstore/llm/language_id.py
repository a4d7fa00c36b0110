"""Language identification of words and texts by a linear-chain conditional random field.

Words are runs of letters, lower-cased.  A word's features are its prefixes and suffixes (1 to 3 letters), its 2- and
3-letter groups with word ends, and itself if it is in the lexicon (words seen in two or more training sequences).  The
score of a label sequence is the sum of feature weights and of transition weights between neighbouring labels; both are
learned by maximum likelihood (full-batch Adam on forward-backward gradients).  Training sequences are cut from labelled
texts, half of them spliced from texts of different languages, so that transitions describe code-switched text.

A text's words get label probabilities by forward-backward; its share of each language is the mean probability weighted by
letters.  ``lang_pred`` is the language of the largest share (the first by name of equals) and ``score`` that share.

Null texts and texts without a letter are ``und`` with score 0; so is everything if no labelled text was given.  Whole texts are
labelled, of any length.  Repeated rows get equal results.  Training takes at most ``per_lang`` texts of each label (chosen by
a hash of the text) and ``SEQUENCES`` sequences: the bound of the labelled sample.  Words and score tables kept by a worker
are bounded; no result depends on that.
"""

from __future__ import annotations

import re
import uuid
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import arrow_rows, kept_by_worker

WORD = re.compile(r"[^\W\d_]+")
PER_LANG, SEQUENCES, LENGTH = 150, 1_200, 60
REMEMBERED = 250_000
#: Bytes of texts that are labelled together (a single longer text is labelled alone): bounds a worker's memory.
TOGETHER = 2 << 20


def words_of(text: str) -> list[str]:
    found = WORD.findall(text.lower())
    if len(found) < 4 or not text.isascii():
        found = [w for w in found if w[0].isalpha() or any(map(str.isalpha, w))]
    return found


def features_of(word: str) -> list[str]:
    padded = f"^{word}$"
    out = [padded[i : i + n] for n in (2, 3) for i in range(len(padded) - n + 1)]
    out += [f"<{word[:n]}" for n in (1, 2, 3) if len(word) >= n]
    out += [f">{word[-n:]}" for n in (1, 2, 3) if len(word) >= n]
    out.append(f"={word}")
    return out


@dataclass
class Model:
    labels: list[str]
    index: dict[str, int]  # feature -> row of weights
    weights: np.ndarray  # features x labels
    start: np.ndarray
    step: np.ndarray  # labels x labels, from and to

    def emissions(self, words: list[str]) -> np.ndarray:
        get, ids, ends = self.index.get, [], []
        for w in words:
            ids += [i for i in map(get, features_of(w)) if i is not None]
            ends.append(len(ids))
        total = np.zeros((len(ids) + 1, len(self.labels)))
        np.cumsum(self.weights[ids], axis=0, out=total[1:]) if ids else None
        ends = np.array([0, *ends])
        return total[ends[1:]] - total[ends[:-1]]


def forward_backward(scores: np.ndarray, lengths: np.ndarray, start: np.ndarray, step: np.ndarray, transitions: bool = False):
    """Label probabilities of every word of sequences laid end to end, all sequences a step at a time.

    With ``transitions`` also the expected first labels, the expected transitions and the log-likelihood norm."""
    n, k = scores.shape
    top = scores.max(axis=1, keepdims=True) if n else scores
    e = np.exp(scores - top)
    begin = np.concatenate([[0], np.cumsum(lengths)[:-1]])
    order = np.argsort(-lengths, kind="stable")
    begin, lengths = begin[order], lengths[order]
    most = int(lengths[0]) if len(lengths) else 0
    live = np.searchsorted(-lengths, -np.arange(most), side="left")  # sequences longer than t
    a, b, scale = np.empty_like(e), np.empty_like(e), np.empty(n)
    move, first = np.exp(step), np.exp(start)
    for t in range(most):
        at = begin[: live[t]] + t
        v = (a[at - 1] @ move if t else first[None, :]) * e[at]
        s = v.sum(axis=1)
        a[at], scale[at] = v / s[:, None], s
    for t in range(most - 1, -1, -1):
        m = live[t]
        later = live[t + 1] if t + 1 < most else 0
        at = begin[:m] + t
        v = np.ones((m, k))
        if later:
            nxt = at[:later] + 1
            v[:later] = (e[nxt] * b[nxt] / scale[nxt][:, None]) @ move.T
        b[at] = v
    p = a * b
    p /= p.sum(axis=1, keepdims=True)
    if not transitions:
        return p
    last = np.zeros(n, bool)
    last[begin + lengths - 1] = True
    here = np.flatnonzero(~last)
    pair = np.einsum("ni,nj->ij", a[here], e[here + 1] * b[here + 1] / scale[here + 1][:, None]) * move
    return p, p[begin].sum(axis=0), pair, float(np.log(scale).sum() + top.sum())


def train(rows: list[tuple[str, str]], sequences: int = SEQUENCES, length: int = LENGTH, turns: int = 60, rate: float = 0.15, decay: float = 1e-3, seed: int = 5) -> Model | None:
    """A model from (text, label) rows; None without a labelled word."""
    texts: dict[str, list[list[str]]] = {}
    for text, label in rows:
        found = words_of(text)
        if found:
            texts.setdefault(label, []).append(found)
    labels = sorted(texts)
    if not labels:
        return None
    rng = np.random.default_rng(seed)
    words: list[str] = []
    tags: list[int] = []
    lengths: list[int] = []

    def cut(label: int, n: int) -> None:
        text = texts[labels[label]][rng.integers(len(texts[labels[label]]))]
        at = int(rng.integers(max(1, len(text) - n + 1)))
        piece = text[at : at + n]
        words.extend(piece)
        tags.extend([label] * len(piece))

    for i in range(sequences):
        before = len(words)
        if i % 2 == 0 or len(labels) == 1:
            cut(i // 2 % len(labels), length)
        else:
            while len(words) - before < length:
                cut(int(rng.integers(len(labels))), int(rng.integers(4, 25)))
        lengths.append(len(words) - before)
    types = {w: i for i, w in enumerate(dict.fromkeys(words))}
    ids, gold, sizes, k = np.array([types[w] for w in words]), np.array(tags), np.array(lengths), len(labels)
    uses = np.bincount(ids, minlength=len(types))
    counts: dict[str, int] = {}
    listed = [features_of(w) for w in types]
    for i, fs in enumerate(listed):
        for f in fs:
            counts[f] = counts.get(f, 0) + int(uses[i])
    index = {f: i for i, f in enumerate(f for f, n in counts.items() if n >= 2)}
    of, at = [], []
    for i, fs in enumerate(listed):
        known = [index[f] for f in fs if f in index]
        of += known
        at += [i] * len(known)
    of, at = np.array(of, np.int64), np.array(at, np.int64)
    w, start, step = np.zeros((len(index), k)), np.zeros(k), np.zeros((k, k))
    want = np.zeros((len(types), k))
    np.add.at(want, (ids, gold), 1)
    begin = np.concatenate([[0], np.cumsum(sizes)[:-1]])
    want_start = np.bincount(gold[begin], minlength=k).astype(float)
    inner = np.ones(len(ids), bool)
    inner[begin] = False
    nxt = np.flatnonzero(inner)
    want_step = np.zeros((k, k))
    np.add.at(want_step, (gold[nxt - 1], gold[nxt]), 1)
    state = [(np.zeros_like(x), np.zeros_like(x)) for x in (w, start, step)]
    for turn in range(1, turns + 1):
        by_type = np.stack([np.bincount(at, weights=w[of, j], minlength=len(types)) for j in range(k)], axis=1)
        p, first, pair, _ = forward_backward(by_type[ids], sizes, start, step, transitions=True)
        have = np.stack([np.bincount(ids, weights=p[:, j], minlength=len(types)) for j in range(k)], axis=1)
        miss = want - have
        slope = np.stack([np.bincount(of, weights=miss[at, j], minlength=len(index)) for j in range(k)], axis=1)
        for x, g, (m1, m2) in zip((w, start, step), (slope - decay * len(sizes) * w, want_start - first - start, want_step - pair - step), state, strict=True):
            m1 *= 0.9
            m1 += 0.1 * g
            m2 *= 0.99
            m2 += 0.01 * g * g
            x += rate * (m1 / (1 - 0.9**turn)) / (np.sqrt(m2 / (1 - 0.99**turn)) + 1e-8)
    return Model(labels, index, w, start, step)


class Labeller:
    """Word labels and shares of texts under a model, with a bounded memory of word scores."""

    def __init__(self, model: Model):
        self.model, self.known = model, {}
        self.table = np.empty((REMEMBERED, len(model.labels)))

    def scores(self, words: list[str]) -> np.ndarray:
        known = self.known
        new = [w for w in dict.fromkeys(words) if w not in known]
        if len(known) + len(new) > REMEMBERED:
            known.clear()
            new = list(dict.fromkeys(words))
            if len(new) > REMEMBERED:
                own = {w: i for i, w in enumerate(new)}
                return self.model.emissions(new)[[own[w] for w in words]]
        if new:
            self.table[len(known) : len(known) + len(new)] = self.model.emissions(new)
            for w in new:
                known[w] = len(known)
        return self.table[list(map(known.__getitem__, words))]

    def words(self, texts: list[list[str]]) -> list[np.ndarray]:
        """Label probabilities of the words of each text."""
        full = [t for t in texts if t]
        flat = [w for t in full for w in t]
        if not flat:
            return [np.empty((0, len(self.model.labels)))] * len(texts)
        sizes = np.array([len(t) for t in full])
        p = forward_backward(self.scores(flat), sizes, self.model.start, self.model.step)
        parts = iter(np.split(p, np.cumsum(sizes)[:-1]))
        return [next(parts) if t else np.empty((0, len(self.model.labels))) for t in texts]

    def shares(self, texts: list[str | None]) -> list[tuple[str, float]]:
        split = [words_of(t) if t else [] for t in texts]
        out = []
        for words, p in zip(split, self.words(split), strict=True):
            if not words:
                out.append(("und", 0.0))
                continue
            weight = np.fromiter(map(len, words), float, len(words))
            share = weight @ p / weight.sum()
            best = int(np.argmax(share))
            out.append((self.model.labels[best], float(min(1.0, max(0.0, share[best])))))
        return out

    def column(self, texts: pa.Array) -> list[tuple[str, float]]:
        """``shares`` of an Arrow column, a bounded group of texts at a time: the longest first, as a group takes as many steps as its
        longest text has words."""
        sizes = pc.fill_null(pc.binary_length(texts), 0).to_numpy(zero_copy_only=False)
        order = np.argsort(-sizes.astype(np.int64), kind="stable")
        out: list = [None] * len(order)
        a = 0
        while a < len(order):
            b, size = a + 1, int(sizes[order[a]])
            while b < len(order) and size + sizes[order[b]] <= TOGETHER:
                size += int(sizes[order[b]])
                b += 1
            for i, share in zip(order[a:b].tolist(), self.shares(texts.take(pa.array(order[a:b])).to_pylist()), strict=True):
                out[i] = share
            a = b
        return out


def held_out(key: str = "doc_id"):
    return F.coalesce(F.crc32(F.col(f"`{key}`").cast("string").cast("binary")) % 3 == 1, F.lit(False))


def training_rows(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", per_lang: int = PER_LANG) -> list[tuple[str, str]]:
    """At most ``per_lang`` (text, label) rows of each label that are not held out."""
    some = docs.where(~held_out(key) & F.col(f"`{lang}`").isNotNull() & F.col(f"`{text}`").isNotNull())
    rows = some.select(F.col(f"`{lang}`").alias("l"), F.col(f"`{key}`").alias("k"), F.xxhash64(F.col(f"`{text}`")).alias("h"))
    first = rows.withColumn("r", F.row_number().over(Window.partitionBy("l").orderBy("h", "k"))).where(F.col("r") <= per_lang).select("k", "l").distinct()
    picked = some.join(F.broadcast(first), (some[f"`{key}`"] == first["k"]) & (some[f"`{lang}`"] == first["l"]), "left_semi")  # per_lang rows a label
    return sorted((r["t"], r["l"]) for r in picked.select(F.col(f"`{text}`").alias("t"), F.col(f"`{lang}`").alias("l")).collect())


def identify(docs: DataFrame, text: str = "text", lang: str = "lang", key: str = "doc_id", model: Model | None = None, per_lang: int = PER_LANG) -> DataFrame:
    """(key, held_out, lang_pred, score) for every row of ``docs``."""
    spark = docs.sparkSession
    if model is None:
        model = train(training_rows(docs, text, lang, key, per_lang))
    rows = docs.select(F.col(f"`{key}`"), held_out(key).alias("held_out"), F.col(f"`{text}`").alias("_t"))
    if model is None:
        return rows.select(key, "held_out", F.lit("und").alias("lang_pred"), F.lit(0.0).alias("score"))
    arrow_rows(spark)
    shared, mine = spark.sparkContext.broadcast(model), uuid.uuid4().hex  # its size is bounded by the training sample

    def run(batches):
        labeller = kept_by_worker(mine, lambda: Labeller(shared.value))
        for batch in batches:
            got = labeller.column(batch.column(2))
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array([g[0] for g in got], pa.string()), pa.array([g[1] for g in got], pa.float64())], names=[key, "held_out", "lang_pred", "score"])

    kind = rows.schema[0].dataType.simpleString()
    return rows.mapInArrow(run, f"`{key}` {kind}, held_out boolean, lang_pred string, score double")


def in_known_language(docs: DataFrame, least: float, text: str = "text", lang: str = "lang", key: str = "doc_id", per_lang: int = PER_LANG) -> DataFrame:
    """The rows of ``docs``, with all columns, whose text has a language of a share of at least ``least``; no exchange."""
    spark = docs.sparkSession
    model = train(training_rows(docs, text, lang, key, per_lang))
    if model is None:
        return docs.limit(0)
    arrow_rows(spark)
    shared, mine, at = spark.sparkContext.broadcast(model), uuid.uuid4().hex, docs.columns.index(text)  # its size is bounded by the training sample

    def run(batches):
        labeller = kept_by_worker(mine, lambda: Labeller(shared.value))
        for batch in batches:
            got = labeller.column(batch.column(at))
            yield batch.filter(pa.array([label != "und" and score >= least for label, score in got], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
