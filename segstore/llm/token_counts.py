"""Token counts by byte-pair merging on a heap over a linked list of symbols.

A text is cut where no vocabulary piece can cross: before a run of space marks and around line ends
(``pieces.Vocabulary`` refuses a vocabulary in which a piece crosses them).  Merges in one unit
therefore never touch another, and the count of a text is the sum over its units.  The count of a unit is its symbols
less its merges, plus the extra bytes of symbols the vocabulary lacks.  No identifiers are made.

Null text counts as empty; an empty text has no tokens; any length is counted whole.
"""

from __future__ import annotations

import re
from heapq import heapify, heappop, heappush

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows
from .pieces import SPACE, default_model, vocabulary

UNITS = re.compile(f"{SPACE}*[^{SPACE}\n]+|{SPACE}+|\n")
#: Counts of units in one generation of a worker's memory.  A full generation is kept as the older one and the
#: one before is dropped, so memory is bounded; no result depends on it.
REMEMBERED = 300_000


def merged(unit: str, rank: dict) -> list[str]:
    """The symbols of a unit after all merges: the lowest rank first, the leftmost of equal ranks.

    A heap entry is one integer: rank, position of the left symbol and length of the pair, in this order of weight.
    """
    n = len(unit)
    get, width = rank.get, n.bit_length() + 1
    low, double = (1 << width) - 1, 2 * width
    heap = []
    for i in range(n - 1):
        r = get(unit[i : i + 2])
        if r is not None:
            heap.append(r << double | i << width | 2)
    if not heap:
        return list(unit)
    heapify(heap)
    end = list(range(1, n + 1))  # where the symbol that starts here ends; 0 once it is merged into its left neighbour
    left = list(range(-1, n - 1))
    while heap:
        entry = heappop(heap)
        i, size = entry >> width & low, entry & low
        j = end[i]
        if not j or j >= n or end[j] - i != size:
            continue  # one of the two was merged meanwhile
        k = end[i] = end[j]
        end[j] = 0
        if k < n:
            left[k] = i
            r = get(unit[i : end[k]])
            if r is not None:
                heappush(heap, r << double | i << width | end[k] - i)
        h = left[i]
        if h >= 0:
            r = get(unit[h:k])
            if r is not None:
                heappush(heap, r << double | h << width | k - h)
    out, i = [], 0
    while i < n:
        out.append(unit[i : end[i]])
        i = end[i]
    return out


class _Memory(dict):
    """word -> count of ``mark + word``, two generations."""

    def __init__(self, mark: str, of_unit):
        self.mark, self.of_unit, self.older = mark, of_unit, {}

    def __missing__(self, word: str) -> int:
        n = self.older.get(word)
        if n is None:
            n = self.of_unit(self.mark + word)
        if len(word) <= 32:
            if len(self) >= REMEMBERED:
                self.older = dict(self)
                self.clear()
            self[word] = n
        return n


class Counter:
    def __init__(self, path: str):
        self.vocab = vocabulary(path)
        self.rank = {p: int(r) for p, r in self.vocab.rank.items()}
        self.marked, self.bare = _Memory(SPACE, self.of_unit), _Memory("", self.of_unit)

    def of_unit(self, unit: str) -> int:
        rank = self.rank
        parts = merged(unit, rank)
        return len(parts) + sum(len(s.encode("utf-8")) - 1 for s in parts if s not in rank)

    def of_text(self, text: str) -> int:
        """Lines are split into words at single spaces; a line with other spacing goes through ``UNITS``."""
        if not text:
            return 0
        if SPACE in text:
            return sum(map(self.of_unit, UNITS.findall(self.vocab.normalize(text))))
        total = text.count("\n")  # the vocabulary has no line end: one byte each
        marked = self.marked.__getitem__
        for number, line in enumerate(text.split("\n")):
            words = line.split(" ")
            if "" in words:
                unit = SPACE * (number == 0) + line.replace(" ", SPACE)
                total += sum(map(self.of_unit, UNITS.findall(unit)))
                continue
            if number:
                total += self.bare[words[0]]
                del words[0]
            total += sum(map(marked, words))
        return total


def count_tokens(docs: DataFrame, text: str = "text", keys: tuple[str, ...] = ("doc_id",), model: str | None = None, limit: int = 4096) -> DataFrame:
    """``keys``, n_bytes (UTF-8 length), n_tokens and over_limit (n_tokens > limit) for every row of ``docs``."""
    path = model or default_model()
    arrow_rows(docs.sparkSession)
    picked = docs.select(*[F.col(f"`{k}`") for k in keys], F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("_text"))
    sized = picked.select(*[F.col(f"`{k}`") for k in keys], F.octet_length("_text").cast("long").alias("n_bytes"), "_text")

    def run(batches):
        counter = Counter(path)
        for batch in batches:
            counts = [counter.of_text(t) for t in batch.column(batch.num_columns - 1).to_pylist()]
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(counts, pa.int64())], names=[*batch.schema.names[:-1], "n_tokens"])

    schema = ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in sized.schema.fields[:-1]) + ", n_tokens bigint"
    out = sized.mapInArrow(run, schema)
    return out.withColumn("over_limit", F.col("n_tokens") > limit)
