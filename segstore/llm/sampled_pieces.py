"""Piece encoding and decoding, and sampled segmentations without replacement by Gumbel top-k.

Encoding is by best merges, unit by unit (ours for short units, the library's for long ones), decoding joins pieces and byte pieces back to text.

Sampling.  A text's lattice has every split into vocabulary pieces (characters that the vocabulary lacks are spelled in
byte pieces); a split's probability is the normalized product of its pieces' weights, ``(2 + rank) ** -alpha`` for a piece of
merge rank ``rank``.  Sums over all continuations are exact (forward sums inside a unit, and units are independent), so a node of the
search can be given the maximum of the Gumbel-perturbed log-probabilities below it.  The search keeps the open nodes by that
maximum and opens the best first.  To open a node is to follow it down to the leaf that attains the maximum; what
branches off at each step on the way is a new node whose maximum is a Gumbel at its own log-mass, cut at the maximum of the node
opened.  The first k leaves are k distinct splits, drawn without replacement.  Of the nodes that branch off one way only the
best can come next, but all stay open until the end.  The best maximum left after k leaves is the threshold kappa, and a sample's
inclusion score is the chance ``1 - exp(-exp(log p - kappa))`` of passing it.

Random numbers come from a counter hash of the row key, so results depend on key, text and parameters only, never on batches or
partitions.  Null texts count as empty; an empty text has one split, the empty one, with score 1.  A text with
fewer than k splits gives all it has, with score 1.  Texts of any length are sampled whole.  Repeated rows with one key give
equal results.
"""

from __future__ import annotations

import math
from collections.abc import Iterable
from functools import lru_cache
from itertools import chain, count, islice

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import arrow_rows, kept_by_worker
from .pieces import SPACE, default_model, vocabulary
from .token_counts import UNITS, Counter, merged

ALPHA, SAMPLES = 1.0, 2
#: Characters that one round of the search handles together, and edges of the lattices of known units that a worker keeps:
#: both bound its memory, no result depends on them.
TOGETHER, KEPT_EDGES = 400_000, 5_500_000
#: Characters of units whose lattices are built, and which are merged, together (a longer unit alone): bounds memory.
BUILT_TOGETHER = 30_000
#: Units of at most so many characters are merged side by side, a merge of each in a round; the library encodes longer ones.
SHORT = 32
#: Words that the library encodes as one text: its work on a text grows faster than the text does.
TOGETHER_ENCODED = 2_000
#: Log-probability of a way's beginning down to which branches are looked at first; see ``Way``.
NEAR = -80.0
_GOLD, _M1, _M2 = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xBF58476D1CE4E5B9), np.uint64(0x94D049BB133111EB)


def _mix(x: np.ndarray) -> np.ndarray:
    x = x ^ (x >> np.uint64(30))
    x *= _M1
    x ^= x >> np.uint64(27)
    x *= _M2
    x ^= x >> np.uint64(31)
    return x


def uniforms(seed: np.ndarray, counter: np.ndarray) -> np.ndarray:
    """Numbers strictly between 0 and 1 from row seeds and counters."""
    with np.errstate(over="ignore"):
        h = _mix(seed + counter.astype(np.uint64) * _GOLD)
    return ((h >> np.uint64(12)).astype(np.float64) + 0.5) * 2.0**-52


@lru_cache(maxsize=4)
def library(path: str):
    import sentencepiece

    return sentencepiece.SentencePieceProcessor(model_file=path)


def decode(ids: list[int], path: str | None = None) -> str:
    """The text of piece identifiers: byte pieces are joined and read as UTF-8, marks become spaces, and the leading one goes."""
    vocab = vocabulary(path or default_model())
    back = {i: b for b, i in vocab.byte_id.items()}
    raw = b"".join(bytes([back[i]]) if i in back else vocab.pieces[i][0].encode("utf-8") for i in ids)
    text = raw.decode("utf-8", "replace").replace(SPACE, " ")
    return text[1:] if text.startswith(" ") else text


def units_of(text: str) -> list[str]:
    """The units of a text's marked form: those of ``UNITS``, found by splitting where the spacing is plain."""
    if not text:
        return []
    if "  " in text or SPACE in text or "\0" in text or " \n" in text or "\n " in text or text[0] == " " or text[-1] == " ":
        return UNITS.findall(SPACE + text.replace(" ", SPACE))
    marked = SPACE + text.replace(" ", "\0" + SPACE)
    if "\n" in marked:
        if marked[1] == "\n":  # the leading mark stands alone
            return UNITS.findall(marked.replace("\0", ""))
        return list(filter(None, marked.replace("\n", "\0\n\0").split("\0")))
    return marked.split("\0")


class Units:
    """What lattices are built from: piece weights, found by the hash of a piece's characters."""

    def __init__(self, path: str, alpha: float):
        v = vocabulary(path)
        n = len(v.rank)
        self.weight = {p: (2.0 + min(r, n)) ** -alpha for p, r in v.rank.items()}
        self.id, self.longest, self.byte = v.id, v.longest, v.byte_id
        self.lost = (2.0 + n) ** -alpha  # for each byte of a character the vocabulary lacks
        names = list(self.weight)
        hashes = np.array([self.hash_of(p) for p in names], np.uint64)
        order = np.argsort(hashes)
        self.hashes = hashes[order]
        if np.any(self.hashes[1:] == self.hashes[:-1]):
            raise ValueError("two pieces have one hash")
        self.weights = np.array([self.weight[names[i]] for i in order])
        self.ranks = np.array([int(v.rank[names[i]]) for i in order], np.int64)
        self.powers = np.array([pow(int(_GOLD), n, 1 << 64) for n in range(SHORT + 1)], np.uint64)
        #: Characters of the pieces end to end, and where each piece begins.
        self.spelled = np.frombuffer("".join([names[i] for i in order]).encode("utf-32-le"), np.uint32)
        lengths = np.array([len(names[i]) for i in order], np.int64)
        self.spells = np.cumsum(lengths) - lengths
        self.kind = np.int16 if len(v.pieces) <= 1 << 15 else np.int32
        self.ids = np.array([self.id[names[i]] for i in order], self.kind)
        #: Characters of each piece; the last four are for -1 to -4, a character that the vocabulary lacks.
        self.sizes = np.array([*(len(p) for p, *_ in v.pieces), 1, 1, 1, 1], np.int64)
        # a piece is looked up under the first bits of its hash; few slots hold two pieces or more
        bits = 20
        self.shift = np.uint64(64 - bits)
        edges = np.searchsorted(self.hashes, np.arange((1 << bits) + 1, dtype=np.float64) * 2.0 ** (64 - bits))
        self.slot, held = np.minimum(edges[:-1], len(names) - 1).astype(np.int32), np.diff(edges)
        self.crowded, self.deep = held > 1, int(held.max())
        #: Of each slot: 1 if a piece is there, 2 if the beginning of a longer piece is.
        self.held = (held > 0).astype(np.uint8)
        begun = np.array([self.hash_of(b) for b in {p[:n] for p in names for n in range(1, len(p))}], np.uint64)
        self.held[(begun >> self.shift).astype(np.int64)] |= 2

    @staticmethod
    def hash_of(piece: str) -> int:
        h = 0
        for c in piece:
            h = (h * int(_GOLD) + ord(c) + 1) & 0xFFFFFFFFFFFFFFFF
        return h * int(_M1) & 0xFFFFFFFFFFFFFFFF

    def find(self, h: np.ndarray) -> np.ndarray:
        """Place of each hash among the pieces, -1 where there is none."""
        where = h >> self.shift
        at = self.slot[where]
        hit = self.hashes[at] == h
        out = np.where(hit, at, np.int32(-1))
        rest = np.nonzero(self.crowded[where] & ~hit)
        if len(rest[0]):
            last = len(self.hashes) - 1
            for step in range(1, self.deep):
                near = np.minimum(at[rest] + step, last)
                good = self.hashes[near] == h[rest]
                out[tuple(x[good] for x in rest)] = near[good]
        return out

    def build(self, units: list[str]) -> tuple[np.ndarray, ...]:
        """Lattices of units: (edges into each node, cumulated probabilities, pieces).

        Node e of a unit is its first e characters.  The edges into a node have the piece (-n for a character of n bytes that the
        vocabulary lacks) and their probability given the node, cumulated, the longest piece first."""
        m = len(units)
        lengths = np.fromiter(map(len, units), np.int64, m)
        chars = np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
        begin, place = np.cumsum(lengths) - lengths, np.arange(len(chars))
        unit = np.repeat(np.arange(m), lengths)
        left = (begin + lengths)[unit] - place  # characters from each on
        found = []
        with np.errstate(over="ignore"):
            start, h = place, np.zeros(len(chars), np.uint64)
            for size in range(1, self.longest + 1):
                h = h * _GOLD
                h += chars[start + (size - 1)] if size > 1 else chars
                h += np.uint64(1)
                x = h * _M1
                held = self.held[(x >> self.shift).view(np.int64)]
                near = np.flatnonzero(held & 1)  # most strings share no slot with a piece
                at = self.find(x[near])
                hit = np.flatnonzero(at >= 0)
                at = at[hit]
                found.append((start[near[hit]] + (size - 1), self.weights[at], self.ids[at]))
                if size == 1 and len(hit) < len(chars):
                    lost = np.ones(len(chars), bool)
                    lost[near[hit]] = False
                    lost = np.flatnonzero(lost)
                    c = chars[lost]
                    size_of = 1 + (c > 0x7F).astype(np.int32) + (c > 0x7FF) + (c > 0xFFFF)
                    found[0] = tuple(map(np.concatenate, zip(found[0], (lost, self.lost ** size_of.astype(float), (-size_of).astype(self.kind)), strict=True)))
                on = np.flatnonzero(held & 2)  # only what may begin a longer piece is looked at again
                on = on[left[start[on]] > size]
                if not len(on):
                    break
                start, h = start[on], h[on]
        # edges by (place in the unit, unit), so that each step of the sums below is one slice
        many = np.bincount(found[0][0], minlength=len(chars))
        for end, *_ in found[1:]:
            many[end] += 1
        depth = place - begin[unit]
        longest = int(lengths.max())
        order = np.argsort(depth.astype(np.int16) if longest < 1 << 15 else depth, kind="stable")
        many_in = many[order]
        stop = np.cumsum(many_in)
        first = np.empty(len(chars), np.int64)
        first[order] = stop - many_in
        node = place + unit + 1
        weight, piece, source = np.empty(stop[-1]), np.empty(stop[-1], self.kind), np.empty(stop[-1], np.int64)
        free = first.copy()
        for size in range(len(found), 0, -1):
            end, weights, pieces = found[size - 1]
            to = free[end]
            free[end] += 1
            weight[to], piece[to], source[to] = weights, pieces, node[end] - size
        mass, total = np.ones(len(chars) + m), np.empty(len(chars))
        nodes, begins = node[order], first[order]
        a = low = 0
        for e, count in enumerate(np.bincount(depth).tolist(), 1):
            b = a + count
            high = int(stop[b - 1])
            w = weight[low:high]
            w *= mass[source[low:high]]
            sums = np.add.reduceat(w, begins[a:b] - low)
            total[a:b] = mass[nodes[a:b]] = sums
            small = np.flatnonzero(sums < 1e-200) if sums.min() < 1e-200 else ()
            if len(small):  # only ratios matter; other units stay as they are
                near = nodes[a:b][small, None] - np.arange(min(self.longest, e) + 1)
                mass[near] /= sums[small, None]
            a, low = b, high
        weight /= np.repeat(total, many_in)
        edge = _runs(first, many)
        cum, piece = weight[edge], piece[edge]
        last = np.cumsum(many)
        begins, j = last - many, 1
        while len(more := np.flatnonzero(many > j)):
            at = begins[more] + j
            cum[at] += cum[at - 1]
            begins, many, j = begins[more], many[more], j + 1
        cum[last - 1] = 1.0
        counts = np.zeros(len(chars) + m, np.int64)
        counts[node] = np.diff(last, prepend=0)
        return counts, cum, piece

    def merge(self, units: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(number of pieces after all merges, whether they spell the unit) of units of 1 to ``SHORT`` characters.

        Each round makes one merge in every unit that has one left: the pair of the lowest rank, the leftmost of equals."""
        lengths = np.fromiter(map(len, units), np.int64, len(units))
        chars = np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), np.uint32)
        begin, place, none = np.cumsum(lengths) - lengths, np.arange(len(chars)), np.iinfo(np.int64).max
        unit = np.repeat(np.arange(len(units)), lengths)
        start, stop = begin[unit], (begin + lengths)[unit]
        h, size, after, before = chars.astype(np.uint64) + np.uint64(1), np.ones(len(chars), np.int64), place + 1, place - 1
        pair = np.full(len(chars), none)  # rank of the pair that begins here, and its place

        def rate(i: np.ndarray) -> None:
            j = after[i]
            with np.errstate(over="ignore"):
                x = (h[i] * self.powers[size[j]] + h[j]) * _M1
            near = np.flatnonzero(self.held[(x >> self.shift).view(np.int64)] & 1)
            at = self.find(x[near])
            near, at = near[at >= 0], at[at >= 0]
            pair[i] = none
            pair[i[near]] = (self.ranks[at] << 32) | i[near]

        rate(np.flatnonzero(after < stop))
        count = lengths.copy()
        while True:
            best = np.minimum.reduceat(pair, begin)
            live = np.flatnonzero(best < none)
            if not len(live):
                break
            count[live] -= 1
            i = best[live] & 0xFFFFFFFF
            j = after[i]
            k = after[j]
            with np.errstate(over="ignore"):
                h[i] = h[i] * self.powers[size[j]] + h[j]
            size[i] += size[j]
            after[i], size[j], pair[i], pair[j] = k, 0, none, none
            more = k < stop[i]
            before[k[more]] = i[more]
            left = before[i]
            rate(np.concatenate([i[more], left[left >= start[i]]]))
        stays = np.flatnonzero(size)
        with np.errstate(over="ignore"):
            at = self.find(h[stays] * _M1)
        lost = stays[at < 0]  # characters that the vocabulary lacks: their bytes
        c = chars[lost]
        np.add.at(count, unit[lost], (c > 0x7F).astype(np.int64) + (c > 0x7FF) + (c > 0xFFFF))
        fine = np.ones(len(units), bool)
        fine[unit[lost[(c >> 11) == 0x1B]]] = False  # half a surrogate pair has no UTF-8
        stays, at = stays[at >= 0], at[at >= 0]
        where = _runs(stays, size[stays])
        fine[unit[where[self.spelled[_runs(self.spells[at], size[stays])] != chars[where]]]] = False
        return count, fine


class Encoder:
    """Best-merge identifiers of units: the library encodes words behind one mark (it adds the mark itself), our own merges the
    rest (words after line ends, runs of marks)."""

    def __init__(self, path: str):
        self.lib, self.rank, self.vocab = library(path), Counter(path).rank, vocabulary(path)
        self.name = [p for p, *_ in self.vocab.pieces]
        self.raw = {i: b for b, i in self.vocab.byte_id.items()}
        self.high = {i for i, b in self.raw.items() if b > 0x7F}
        self.shown = [chr(self.raw[i]) if i in self.raw else p for i, p in enumerate(self.name)]
        self.begins = np.array([p.startswith(SPACE) for p in self.name], bool)

    def _own(self, unit: str) -> list[int]:
        ids, byte = self.vocab.id, self.vocab.byte_id
        return [i for s in merged(unit, self.rank) for i in ([ids[s]] if s in ids else [byte[b] for b in s.encode("utf-8")])]

    def encode(self, units: list[str]) -> list[list[int]]:
        words = [u for u in units if len(u) > 1 and u[0] == SPACE and u[1] != SPACE]
        made = iter(self.lib.encode([w[1:] for w in words], num_threads=1))
        return [next(made) if len(u) > 1 and u[0] == SPACE and u[1] != SPACE else self._own(u) for u in units]

    def marked(self, ids: list[int]) -> str:
        """The characters that pieces stand for, marks and all; runs of byte pieces are read as UTF-8."""
        name, raw = self.name, self.raw
        if self.high.isdisjoint(ids):
            return "".join(map(self.shown.__getitem__, ids))
        return b"".join(bytes([raw[i]]) if i in raw else name[i].encode("utf-8", "surrogatepass") for i in ids).decode("utf-8", "replace")

    def measure(self, units: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """(number of pieces, whether they decode to the unit again) of every unit.  A text's pieces are those of its units, and
        its decoding is theirs in a row, so it comes back if all of them do and no mark stood in it.

        Words behind one mark are encoded as one text, which no piece crosses from word to word; what starts with a mark is the
        first piece of the next word.  Words without marks are encoded behind line ends, which are no part of any piece."""
        count, fine = np.zeros(len(units), np.int64), np.ones(len(units), bool)
        word = np.array([u[0] == SPACE and len(u) > 1 and u[1] != SPACE for u in units], bool)
        plain = np.zeros(len(units), bool)
        rest = np.flatnonzero(~word)
        plain[rest] = [SPACE not in units[i] and "\n" not in units[i] for i in rest]
        for i in np.flatnonzero(~word & ~plain):
            ids = self._own(units[i])
            count[i], fine[i] = len(ids), self.marked(ids) == units[i]
        for kind in (word, plain):
            at = np.flatnonzero(kind)
            for a in range(0, len(at), TOGETHER_ENCODED):
                some = at[a : a + TOGETHER_ENCODED]
                if kind is word:
                    text = "".join([units[i] for i in some])
                    ids = self.lib.encode(text[1:].replace(SPACE, " "), num_threads=1)
                    begins, own = np.flatnonzero(self.begins[ids]), 0
                else:
                    text = SPACE + "\n" + "\n".join([units[i] for i in some])
                    ids = self.lib.encode(text[1:], num_threads=1)
                    begins, own = np.flatnonzero(np.array(ids) == self.vocab.byte_id.get(10, -1)), 1
                if len(begins) == len(some):
                    count[some] = np.diff(np.append(begins, len(ids))) - own
                    if self.marked(ids) == text:
                        continue
                for i, one in zip(some, self.encode([units[i] for i in some]), strict=True):
                    count[i], fine[i] = len(one), self.marked(one) == units[i]
        return count, fine


def _runs(start: np.ndarray, length: np.ndarray) -> np.ndarray:
    """start[0], start[0] + 1, ... of length[0] numbers, then those of the next run."""
    ends = np.cumsum(length)
    return np.arange(ends[-1] if len(ends) else 0) + np.repeat(start - (ends - length), length)


class Lattices:
    """The lattices of distinct units, nodes of units and edges of nodes laid end to end, and what the encoder says of them.

    Units met before are not built again.  Past ``KEPT_EDGES`` edges those used once are forgotten before the next texts, and so are
    those used least if that leaves more than half."""

    def __init__(self, units: Units, coder: Encoder | None = None, kept: int = KEPT_EDGES):
        self.units, self.coder, self.kept = units, coder, kept
        #: Of each edge: cumulated probability given its node, the piece.
        self.fields = (("cum", np.float64), ("piece", units.kind))
        self.forget()

    def forget(self, keep: np.ndarray | None = None) -> None:
        """Only the types ``keep`` (ascending) stay, in new arrays (one after the other, so that no two copies of all are held), and
        what they were used before counts half."""
        held, room, names = getattr(self, "held", {}), self.kept // 16 + 2, getattr(self, "names", [])
        keep = np.empty(0, np.int64) if keep is None else keep
        kinds = {name: (self.kept + (1 << 18), kind) for name, kind in self.fields} | {"first": (8 * room, np.int32), "base": (room, np.int64), "count": (room, np.int32), "fine": (room, bool), "uses": (room, np.int32)}
        stay = {}
        if len(keep):
            base, first = held["base"], held["first"]
            lengths = base[keep + 1] - base[keep]
            node = _runs(base[keep], lengths)
            counts = first[node + 1] - first[node]
            edge = _runs(first[base[keep]], first[base[keep + 1]] - first[base[keep]])
            stay = {name: edge for name, _ in self.fields} | {"uses": keep} | ({"count": keep, "fine": keep} if self.coder is not None else {})
        self.held, self.names, self.edges, self.nodes = held, [names[i] for i in keep], 0, 0
        for name, (size, kind) in kinds.items():
            kept = held[name][stay[name]] if name in stay else None
            held[name] = np.zeros(size, kind)  # pages not written to take no memory
            if kept is not None:
                self._put(name, 0, kept)
        if len(keep):
            self._put("first", 1, np.cumsum(counts)), self._put("base", 1, np.cumsum(lengths))
            held["uses"] //= 2
            self.edges, self.nodes = len(edge), len(node)
        self.types = dict(zip(self.names, range(len(self.names)), strict=True))

    def _put(self, name: str, at: int, values: np.ndarray) -> None:
        old = self.held[name]
        if at + len(values) > len(old):
            new = np.empty(max(at + len(values), 2 * len(old)), old.dtype)
            new[:at] = old[:at]
            self.held[name] = old = new
        old[at : at + len(values)] = values

    def add(self, us: list[str]) -> None:
        """Builds ``us``, which get the next numbers."""
        lengths = np.fromiter(map(len, us), np.int64, len(us))
        ends, old, a = np.cumsum(lengths), len(self.names), 0
        pieces, fine, short = np.zeros(len(us), np.int64), np.zeros(len(us), bool), lengths <= SHORT
        while a < len(us):
            b = max(a + 1, int(np.searchsorted(ends, (ends[a - 1] if a else 0) + BUILT_TOGETHER, side="right")))
            counts, *made = self.units.build(us[a:b])
            for (name, _), values in zip(self.fields, made, strict=True):
                self._put(name, self.edges, values)
            if self.edges + len(made[0]) >= 1 << 31:
                self.held["first"] = self.held["first"].astype(np.int64)
            self._put("first", self.nodes + 1, self.edges + np.cumsum(counts))
            self._put("base", old + a + 1, self.nodes + np.cumsum(lengths[a:b] + 1))
            some = a + np.flatnonzero(short[a:b])
            if self.coder is not None and len(some):
                pieces[some], fine[some] = self.units.merge([us[i] for i in some.tolist()])
            self.edges, self.nodes, a = self.edges + len(made[0]), self.nodes + len(counts), b
        self._put("uses", old, np.zeros(len(us), np.int32))
        if self.coder is not None:
            long = np.flatnonzero(~short)
            if len(long):
                pieces[long], fine[long] = self.coder.measure([us[i] for i in long.tolist()])
            self._put("count", old, pieces), self._put("fine", old, fine)
        self.names += us
        self.types.update(zip(us, range(old, len(self.names)), strict=True))

    def types_of(self, flat: Iterable[str]) -> np.ndarray:
        if self.edges > self.kept:
            uses = self.held["uses"]
            keep = np.flatnonzero(uses[: len(self.names)] > 1)
            base, first = self.held["base"], self.held["first"]
            size = first[base[keep + 1]] - first[base[keep]]
            if 2 * size.sum() > self.kept:
                order = np.argsort(-uses[keep], kind="stable")
                keep = np.sort(keep[order[2 * np.cumsum(size[order]) <= self.kept]])
            self.forget(keep)
        old = len(self.names)  # a unit not met before gets its place behind all numbers at first
        found = np.fromiter(map(self.types.setdefault, flat, count(old)), np.int64)
        late = np.flatnonzero(found >= old)
        if len(late):
            place = found[late] - old
            begins = place == late
            number = np.empty(len(found), np.int64)
            number[late[begins]] = np.arange(old, old + np.count_nonzero(begins))
            found[late] = number[place]
            self.add([*islice(reversed(self.types), np.count_nonzero(begins))][::-1])
        if len(found):
            used = np.bincount(found)
            self.held["uses"][: len(used)] += used
        return found


def known_lattices(path: str, alpha: float) -> Lattices:
    """Those of this worker process: they outlive a task until another operator asks for memory, and no result depends on them."""
    return kept_by_worker(("lattices", path, alpha), lambda: Lattices(Units(path, alpha), Encoder(path)))


class Batch:
    """Several texts over shared lattices: units of texts, nodes of units, edges of nodes."""

    def __init__(self, lattices: Lattices | Units, texts: list[str]):
        if isinstance(lattices, Units):
            lattices = Lattices(lattices)
        sizes = np.zeros(len(texts), np.int64)

        def split():  # a text's strings are looked up and gone before the next text's are made
            for i, text in enumerate(texts):
                units = units_of(text)
                sizes[i] = len(units)
                yield units

        self.type = lattices.types_of(chain.from_iterable(split()))
        self.row = np.repeat(np.arange(len(texts)), sizes)  # text of each unit
        self.own = np.arange(len(self.type)) - np.repeat(np.cumsum(sizes) - sizes, sizes)  # number of each unit in its text
        held, self.names = lattices.held, lattices.names
        self.cum, self.piece, self.sizes = held["cum"], held["piece"], lattices.units.sizes
        self.base, self.first = held["base"], held["first"]  # first node of each type, first edge of each node
        self.count, self.fine = held["count"], held["fine"]

    @property
    def flat(self) -> list[str]:
        """The units of all texts."""
        return [self.names[t] for t in self.type]

    def prob(self, edge: np.ndarray, node: np.ndarray) -> np.ndarray:
        """Probability of edges given the nodes they lead into."""
        return self.cum[edge] - np.where(edge > self.first[node], self.cum[edge - 1], 0.0)

    def draw(self, unit: np.ndarray, node: np.ndarray, seed: np.ndarray, salt: int):
        """Ways from ``node`` (of ``unit``, ascending) back to the unit's start: step arrays (unit, node, edge, probability of the edge
        given the node), in the order (unit, step)."""
        steps = []
        live, at, step = np.arange(len(unit)), node, 0
        base, seeds, own = self.base[self.type[unit]], seed[self.row[unit]], (self.own[unit] << 24) + salt
        counts = np.zeros(len(unit) + 1, np.int64)
        while len(live):
            where = base + at
            u = uniforms(seeds, own + (step << 8))
            edge = self.first[where].astype(np.int64)
            prob = self.cum[edge]
            miss = later = np.flatnonzero(prob < u)
            while len(miss):  # long pieces come first and mostly take it
                edge[miss] += 1
                miss = miss[self.cum[edge[miss]] < u[miss]]
            prob[later] = self.cum[edge[later]] - self.cum[edge[later] - 1]
            steps.append((live, where, edge, prob))
            counts[1:][live] += 1
            at = at - self.sizes[self.piece[edge]]
            go = np.flatnonzero(at > 0)
            live, at, base, seeds, own, step = live[go], at[go], base[go], seeds[go], own[go], step + 1
        offset = np.cumsum(counts)
        units, nodes, edges, probs = (np.empty(offset[-1], kind) for kind in (np.int64, np.int64, np.int64, np.float64))
        for number, (who, where, edge, prob) in enumerate(steps):
            to = offset[who] + number
            units[to], nodes[to], edges[to], probs[to] = unit[who], where, edge, prob
        return units, nodes, edges, probs

    def ends(self, unit: np.ndarray) -> np.ndarray:
        t = self.type[unit]
        return self.base[t + 1] - self.base[t] - 1


class Way:
    """One leaf for every text: its steps, their log-probabilities and the Gumbel maxima of what branches off."""

    def __init__(self, batch: Batch, unit, node, edge, prob, bound, seed, salt, fixed=None):
        self.unit, self.node, self.edge, self.prob = unit, node, edge, prob
        row = batch.row[unit]
        texts = len(bound)
        self.begin = np.searchsorted(row, np.arange(texts + 1))
        log = np.log(np.maximum(self.prob, 1e-300))
        self.logp, lead = np.zeros(texts), np.zeros(len(row))  # lead: log-probability of the steps before
        for t in np.flatnonzero(self.begin[1:] > self.begin[:-1]):  # sums by text, so that no text reaches another
            a, b = self.begin[t], self.begin[t + 1]
            total = np.cumsum(log[a:b])
            self.logp[t], lead[a + 1 : b] = total[-1], total[:-1]
        self.lead, self.row = lead, row
        self.side, self.open = np.full(len(row), -np.inf), np.empty(0, np.int64)
        # a Gumbel number made from 52 bits is below 37: after NEAR no branch can beat one that reaches NEAR + 37
        near = np.flatnonzero(lead >= NEAR)
        self._branch(batch, near, bound, seed, salt, fixed)
        top, _ = self.best(texts)
        weak = np.flatnonzero((top < NEAR + 37) & (self.begin[1:] > self.begin[:-1]))
        if len(weak):
            some = np.zeros(texts, bool)
            some[weak] = True
            self._branch(batch, np.flatnonzero(some[row] & (lead < NEAR)), bound, seed, salt, fixed)

    def _branch(self, batch, at, bound, seed, salt, fixed) -> None:
        row, node, q = self.row[at], self.node[at], self.prob[at]
        many = batch.first[node + 1] - batch.first[node] > 1
        if fixed is not None:  # steps shared with the way this one left: their branches are open there
            many &= at >= fixed[row]
        at, row, q = at[many], row[many], q[many]
        e = -np.log(uniforms(seed[row], at - self.begin[:-1][row] + (1 << 60) + (salt << 50)))
        with np.errstate(divide="ignore"):
            rest = np.log1p(-np.minimum(q, 1.0))
        self.side[at] = -np.logaddexp(-bound[row], np.log(e) - (self.lead[at] + rest))
        self.open = np.sort(np.append(self.open, at))

    def best(self, texts: int) -> tuple[np.ndarray, np.ndarray]:
        """(value, step) of the best open branch of each text; -inf where there is none."""
        value, step = np.full(texts, -np.inf), np.zeros(texts, np.int64)
        if len(self.open):
            side, row = self.side[self.open], self.row[self.open]
            begin = np.flatnonzero(np.append(True, row[1:] != row[:-1]))
            top, of = np.maximum.reduceat(side, begin), row[begin]
            value[of] = top
            at = np.flatnonzero(side == value[row])
            step[of] = self.open[at[np.searchsorted(row[at], of)]]
        return value, step


def sample(batch: Batch, seeds: np.ndarray, k: int) -> tuple[list[Way], np.ndarray, np.ndarray]:
    """Up to ``k`` ways of every text; (ways, valid (k x texts), kappa)."""
    texts = len(seeds)
    with np.errstate(over="ignore"):
        seed = _mix(seeds * _GOLD + np.uint64(k))
    root = -np.log(-np.log(uniforms(seed, np.full(texts, 1 << 61))))
    all_units = np.arange(len(batch.type))
    ways = [Way(batch, *batch.draw(all_units, batch.ends(all_units), seed, 0), root, seed, 0)]
    valid = [np.ones(texts, bool)]
    used: dict[tuple[int, tuple], dict] = {}  # edges taken at a node of the search: of few texts and steps
    for turn in range(1, k + 1):
        found = [w.best(texts) for w in ways]
        value = np.stack([f[0] for f in found])
        way_of = value.argmax(axis=0)
        top = value[way_of, np.arange(texts)]
        if turn == k:
            return ways, np.stack(valid), top
        ok = np.isfinite(top)
        parts_u, parts_n, parts_e, parts_p, more_u, more_at, more_row = [], [], [], [], [], [], []
        fixed = np.zeros(texts, np.int64)
        spare: dict[int, tuple] = {}
        for r in np.flatnonzero(ok):
            w = ways[way_of[r]]
            i = int(found[way_of[r]][1][r])
            unit, node, edge = int(w.unit[i]), int(w.node[i]), int(w.edge[i])
            taken = used.setdefault((int(r), (unit, node, w.edge[w.begin[r] : i].tobytes())), {"edges": [edge]})["edges"]
            lo, hi = int(batch.first[node]), int(batch.first[node + 1])
            here = batch.prob(np.arange(lo, hi), np.full(hi - lo, node))
            p = here.copy()
            p[[t - lo for t in taken]] = 0.0
            c = np.cumsum(p)
            u = float(uniforms(seed[r : r + 1], np.array([(1 << 61) + 2 * turn]))[0]) * c[-1]
            new = lo + min(int(np.searchsorted(c, u, side="left")), hi - lo - 1)
            while p[new - lo] == 0.0:
                new -= 1
            taken.append(new)
            left = float(c[-1] - p[new - lo])
            w.side[i] = -np.inf
            if left > 0 and len(taken) < int((here > 0).sum()):  # the branch stays open for what is left of it
                e = -math.log(float(uniforms(seed[r : r + 1], np.array([(1 << 61) + 2 * turn + 1]))[0]))
                w.side[i] = -np.logaddexp(-top[r], math.log(e) - (w.lead[i] + math.log(left)))
            a, b = int(w.begin[r]), int(w.begin[r + 1])
            parts_u.append(np.append(w.unit[a:i], unit)), parts_n.append(np.append(w.node[a:i], node)), parts_e.append(np.append(w.edge[a:i], new)), parts_p.append(np.append(w.prob[a:i], here[new - lo]))
            fixed[r] = i - a + 1
            spare[int(r)] = (unit, node - int(batch.base[batch.type[unit]]) - int(batch.sizes[batch.piece[new]]))
            del b
        # down to the leaf: the rest of the branching unit, then all later units
        unit_end = np.searchsorted(batch.row, np.arange(texts), side="right")
        for r, (unit, at) in spare.items():
            later = np.arange(unit + 1, unit_end[r])
            if at > 0:
                more_u.append(np.array([unit])), more_at.append(np.array([at]))
            more_u.append(later), more_at.append(batch.ends(later))
            more_row.append(r)
        z = np.empty(0, np.int64)
        fu, fn, fe, fp = batch.draw(np.concatenate(more_u), np.concatenate(more_at), seed, turn) if more_u else (z, z, z, z)
        fixed_rows = np.repeat(np.array(list(spare), np.int64), [len(x) for x in parts_u]) if parts_u else z
        hu, hn, he, hp = (np.concatenate(x) if x else z for x in (parts_u, parts_n, parts_e, parts_p))
        rows = np.concatenate([fixed_rows, batch.row[fu]])
        order = np.argsort(rows, kind="stable")  # the shared beginning of a text before its new steps
        unit, node, edge, prob = (np.concatenate(x)[order] for x in ((hu, fu), (hn, fn), (he, fe), (hp, fp)))
        counted = np.searchsorted(rows[order], np.arange(texts))
        ways.append(Way(batch, unit, node, edge, prob, np.where(ok, top, 0.0), seed, turn, fixed=counted + fixed))
        valid.append(ok)
    raise AssertionError


def ids_of(batch: Batch, way: Way, r: int, texts_units: dict | None = None, byte: dict | None = None, unit_text=None) -> list[int]:
    """Piece identifiers of one text's way, in text order."""
    out: list[int] = []
    steps = range(int(way.begin[r]), int(way.begin[r + 1]))
    group: list[int] = []
    last = None
    for i in steps:
        if way.unit[i] != last:
            out += group[::-1]
            group, last = [], way.unit[i]
        group.append(i)
    out += group[::-1]
    ids: list[int] = []
    for i in out:
        piece = int(batch.piece[way.edge[i]])
        if piece >= 0:
            ids.append(piece)
        else:
            t = batch.type[way.unit[i]]
            end = int(way.node[i] - batch.base[t])
            ids += [byte[b] for b in unit_text[int(way.unit[i])][end - 1].encode("utf-8")]
    return ids


def laid_out(batch: Batch, way: Way, byte: dict[int, int]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(pieces of each text, offsets, identifiers) of one way of all texts, in text order."""
    unit = way.unit
    cut = np.flatnonzero(np.append(True, unit[1:] != unit[:-1])) if len(unit) else np.empty(0, np.int64)
    ends = np.append(cut[1:], len(unit))
    turned = np.repeat(cut + ends - 1, ends - cut) - np.arange(len(unit))  # a unit's steps run from its end to its start
    piece = batch.piece[way.edge[turned]].astype(np.int32)
    if not len(piece) or piece.min() >= 0:
        return np.diff(way.begin), way.begin, piece
    sizes = np.where(piece < 0, -piece, 1).astype(np.int64)
    after = np.concatenate([[0], np.cumsum(sizes)])
    ids = np.repeat(piece, sizes)
    for i in np.flatnonzero(piece < 0):  # characters that the vocabulary lacks
        u, node = int(unit[turned[i]]), int(way.node[turned[i]])
        c = batch.names[batch.type[u]][node - int(batch.base[batch.type[u]]) - 1]
        ids[after[i] : after[i + 1]] = [byte[b] for b in c.encode("utf-8")]
    offsets = after[way.begin]
    return np.diff(offsets), offsets, ids


def segment(docs: DataFrame, text: str = "text", key: str = "doc_id", k: int = SAMPLES, alpha: float = ALPHA, model: str | None = None, emit_ids: bool = True) -> DataFrame:
    """(key, n_pieces, round_trip, samples) for every row of ``docs``: samples is an array of at most ``k`` structs n_pieces, log_prob,
    inclusion and ids (the segmentation; null unless ``emit_ids``), in the order drawn."""
    path = model or default_model()
    arrow_rows(docs.sparkSession, 500)
    rows = docs.select(F.col(f"`{key}`"), F.xxhash64(F.col(f"`{key}`")).alias("_s"), F.coalesce(F.col(f"`{text}`"), F.lit("")).alias("_t"))
    kind = pa.struct([("n_pieces", pa.int32()), ("log_prob", pa.float64()), ("inclusion", pa.float64()), ("ids", pa.list_(pa.int32()))])

    def some(lattices, keys, seeds, texts):
        batch = Batch(lattices, texts)
        ways, valid, kappa = sample(batch, seeds, k)
        n, offsets, ids = zip(*(laid_out(batch, w, lattices.units.byte) for w in ways), strict=True)
        order = (np.arange(len(texts))[:, None] + len(texts) * np.arange(k)[None, :])[valid.T]  # text by text, in the order drawn
        log_p = np.stack([w.logp for w in ways])
        with np.errstate(over="ignore", invalid="ignore"):
            score = np.where(np.isfinite(kappa), -np.expm1(-np.exp(np.minimum(700.0, log_p - kappa))), 1.0)
        lists = None
        if emit_ids:
            shift = np.cumsum([0, *map(len, ids)])
            ends = np.concatenate([[0], *(o[1:] + s for o, s in zip(offsets, shift, strict=False))])
            lists = pa.ListArray.from_arrays(pa.array(ends.astype(np.int32)), pa.array(np.concatenate(ids))).take(pa.array(order))
        else:
            lists = pa.nulls(len(order), pa.list_(pa.int32()))
        parts = [pa.array(np.concatenate(n).astype(np.int32)[order]), pa.array(log_p.ravel()[order]), pa.array(score.ravel()[order]), lists]
        made = pa.ListArray.from_arrays(pa.array(np.concatenate([[0], np.cumsum(valid.sum(axis=0))]).astype(np.int32)), pa.StructArray.from_arrays(parts, fields=list(kind)))
        n_pieces = np.bincount(batch.row, weights=batch.count[batch.type], minlength=len(texts)).astype(np.int64)
        bad = np.bincount(batch.row, weights=~batch.fine[batch.type], minlength=len(texts))
        same = [not x and SPACE not in t for x, t in zip(bad.tolist(), texts, strict=True)]
        return pa.RecordBatch.from_arrays([keys, pa.array(n_pieces), pa.array(same), made], names=[key, "n_pieces", "round_trip", "samples"])

    def run(batches):
        lattices = known_lattices(path, alpha)
        for batch in batches:
            seeds, column = batch.column(1).to_numpy().view(np.uint64), batch.column(2)
            sizes = pc.binary_length(column).to_numpy()
            a = 0
            while a < len(sizes):  # by bytes: a batch of long texts is never held as Python strings at once
                b, size = a + 1, sizes[a]
                while b < len(sizes) and size + sizes[b] <= TOGETHER:
                    size += sizes[b]
                    b += 1
                yield some(lattices, batch.column(0).slice(a, b - a), seeds[a:b], column.slice(a, b - a).to_pylist())
                a = b

    kind_sql = rows.schema[0].dataType.simpleString()
    return rows.mapInArrow(run, f"`{key}` {kind_sql}, n_pieces bigint, round_trip boolean, samples array<struct<n_pieces:int,log_prob:double,inclusion:double,ids:array<int>>>")
