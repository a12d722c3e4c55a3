"""SentencePiece encoding, decoding and sampling of distinct segmentations.

Sampling is Gumbel top-k without replacement over the lattice of all segmentations, by
an A-star search on perturbed log-probabilities. The agenda holds sets of segmentations
with the largest perturbed value each may contain, a Gumbel variate truncated at its
parent's. The best set is popped, its maximiser drawn edge by edge from the exact
conditional (backward sums are the search's exact heuristic), and what the set still
holds is pushed back as smaller sets. The k-th pop is the k-th largest perturbed
segmentation; the agenda's next bound is the threshold for inclusion scores.

A vocabulary trained by merges has ranks, not probabilities: piece r gets probability in
proportion to 1 / (r + ``RANK_SHIFT``); bytes of unknown characters are as likely as the
last piece.

Pieces never cross the start of a blank, so a text is a chain of independent units.
Lattices are built once per distinct unit of a slice, and all units of all its texts
advance together in numpy. Random numbers are a function of (seed, row key, pop, unit,
step), so results depend on no partitioning.

Defined cases
* null or empty text: one sample, of no pieces, with probability one;
* fewer segmentations than asked for: as many as there are, each with inclusion one;
* chances are kept in single precision, which leaves out continuations with less than a
  millionth of a lattice point's mass. Where that would end the agenda of a text, its
  samples are drawn anew by ``exhaustive``, in double precision and with nothing left out;
* a literal U+2581 reads as a blank, as the library has it; repeated rows: equal samples;
* an empty table gives an empty result; other columns are ignored.
"""

from __future__ import annotations

import heapq
import math
import re
import zlib
from bisect import bisect_right
from collections import defaultdict
from collections.abc import Iterable, Iterator
from functools import lru_cache
from itertools import accumulate, chain, count, islice
from operator import sub

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from xxhash import xxh64_intdigest

from .common import text_of

RANK_SHIFT = 10.0
BLANK = "▁"
UNIT = re.compile(f"{BLANK}+[^{BLANK}\n]*|[^{BLANK}\n]+|\n")
#: Characters of text that are worked on at once, and of distinct units that a worker keeps (60 bytes each).
SLICE, CAPACITY = 1_000_000, 4_000_000
CHARS = 1 << 13
#: Piece lengths that most characters need at most: in building, and in what is kept.
SHORT, NARROW = 5, 8


#: Marks a unit that is kept literally; other keys stand for a blank and a word.
LITERAL = "\x00"


def units_of(text: str) -> list[str]:
    """Keys of a text's units in order. Where single blanks part the words, plain splits find them."""
    if "  " in text or LITERAL in text or BLANK in text or text[:1] == " ":
        return [LITERAL + u for u in UNIT.findall(BLANK + text.replace(" ", BLANK))]
    out: list[str] = []
    for i, line in enumerate(text.split("\n")):
        words = line.split(" ")
        if i:
            out.append(LITERAL + "\n")
            words[:1] = [LITERAL + words[0]] if words[0] else []
        out += words
    return out


def unit_of(key: str) -> str:
    return key[1:] if key[:1] == LITERAL else BLANK + key


class Vocabulary:
    """Pieces of a SentencePiece model with a trie whose steps are looked up for whole arrays."""

    def __init__(self, path: str):
        import sentencepiece

        self.sp = sentencepiece.SentencePieceProcessor(model_file=path)
        size = self.sp.get_piece_size()
        special = [self.sp.is_control(i) or self.sp.is_unknown(i) for i in range(size)]
        self.byte_id = {int(self.sp.id_to_piece(i)[3:5], 16): i for i in range(size) if self.sp.is_byte(i)}
        pieces = {self.sp.id_to_piece(i): i for i in range(size) if not special[i] and not self.sp.is_byte(i)}
        self.surface = [b"" if special[i] else bytes([int(self.sp.id_to_piece(i)[3:5], 16)]) if self.sp.is_byte(i) else self.sp.id_to_piece(i).encode() for i in range(size)]
        self.pieces = np.array(self.surface, object)
        #: Surfaces, and one of no bytes for an unknown character.
        self.decoder = pa.array([*self.surface, b""], pa.binary())
        rank = np.array([max(0.0, -self.sp.get_score(i)) if self.surface[i] and not self.sp.is_byte(i) else np.inf for i in range(size)])
        weight = 1 / (rank + RANK_SHIFT)
        last = weight[weight > 0].min()
        weight[list(self.byte_id.values())] = last
        self.logp = np.log(np.maximum(weight, 1e-300) / weight.sum())
        self.ascii_id = np.array([self.byte_id[b] for b in range(128)], np.int16)
        if size > 1 << 15:
            raise ValueError("more pieces than 16 bits number")
        self.byte_logp = float(math.log(last / weight.sum()))
        self.width = max(map(len, pieces))
        self.char = np.full(0x110000, -1, np.int32)
        letters = sorted({c for p in pieces for c in p})
        if len(letters) >= CHARS:
            raise ValueError("more characters than the trie's keys hold")
        self.char[[ord(c) for c in letters]] = np.arange(len(letters))
        step: dict[int, int] = {}
        ends = [-1]
        for p, i in pieces.items():
            state = 0
            for c in p:
                key = state * CHARS + int(self.char[ord(c)])
                nxt = step.get(key)
                if nxt is None:
                    nxt = step[key] = len(ends)
                    ends.append(-1)
                state = nxt
            ends[state] = i
        self.ends = np.array(ends, np.int32)
        self.bits = max(12, len(step).bit_length() + 2)
        self.keys = np.full(1 << self.bits, -1, np.int64)
        self.next = np.full(1 << self.bits, -1, np.int32)
        for k, v in step.items():
            at = self._slot(np.array([k], np.int64))[0]
            while self.keys[at] >= 0:
                at = (at + 1) & ((1 << self.bits) - 1)
            self.keys[at], self.next[at] = k, v

        self.root = self.walk(np.arange(len(letters), dtype=np.int64)).astype(np.int64)

    def _slot(self, keys: np.ndarray) -> np.ndarray:
        return ((keys.astype(np.uint64) * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(64 - self.bits)).astype(np.int64)

    def walk(self, keys: np.ndarray) -> np.ndarray:
        """The trie's next state for each key, or -1."""
        at = self._slot(keys)
        there = self.keys.take(at)
        hit = there == keys
        out = np.where(hit, self.next.take(at), np.int32(-1))
        left = np.flatnonzero(~hit & (there >= 0))
        while len(left):
            at[left] = (at[left] + 1) & ((1 << self.bits) - 1)
            there = self.keys[at[left]]
            hit = there == keys[left]
            out[left[hit]] = self.next[at[left[hit]]]
            left = left[~hit & (there >= 0)]
        return out


@lru_cache(maxsize=2)
def vocabulary(path: str) -> Vocabulary:
    return Vocabulary(path)


class Lattices:
    """Lattices of distinct units side by side: per character the cumulative probability of each piece length.

    Rows hold ``NARROW`` lengths, enough for nearly every character; ``far`` leads from
    the others to whole rows kept apart. Units stay from slice to slice until ``CAPACITY`` characters are held; then all are let go.
    """

    def __init__(self, v: Vocabulary):
        self.v = v
        self._clear(CAPACITY)

    def _clear(self, capacity: int) -> None:
        w = self.v.width
        self.number: defaultdict[str, int] = defaultdict(count().__next__)
        self.start = np.zeros(0, np.int64)
        self.used, self.capacity = 0, capacity
        self.end, self.code = np.zeros(capacity, np.int32), np.zeros(capacity, np.int32)
        self.cum, self.piece = np.ones((capacity, NARROW), np.float32), np.full((capacity, NARROW), -1, np.int16)
        self.far = np.full(capacity, -1, np.int32)
        self.far_cum, self.far_piece = np.ones((0, w), np.float32), np.full((0, w), -1, np.int16)

    def places(self, lists: list[list[str]]) -> np.ndarray:
        """Where each unit of the lists begins, one list after another. Units not held yet are built, in the order of first use: frequent ones then lie close together."""
        for fresh in (False, True):
            had = len(self.number)
            get = self.number.__getitem__
            numbers = np.fromiter(map(get, chain.from_iterable(lists)), np.int64, sum(map(len, lists)))
            new = list(map(unit_of, islice(self.number, had, None)))
            size = sum(map(len, new))
            if fresh or self.used + size <= self.capacity:
                break
            self._clear(max(CAPACITY, sum(len(unit_of(k)) for k in set(chain.from_iterable(lists)))))
        if new:
            self._build(new, size)
        return self.start.take(numbers)

    def _build(self, units: list[str], n: int) -> None:
        v, w, at = self.v, self.v.width, self.used
        lengths = np.fromiter(map(len, units), np.int64, len(units))
        start = np.cumsum(lengths) - lengths
        self.start = np.concatenate([self.start, start + at])
        code = np.frombuffer("".join(units).encode("utf-32-le", "surrogatepass"), "<u4").astype(np.int32)
        end = np.repeat(start + lengths, lengths)
        self.code[at : at + n], self.end[at : at + n] = code, end + at
        ch = v.char[code].astype(np.int64)
        # By length, then character: every step below is then a few passes over whole rows.
        score = np.full((w, n), -np.inf, np.float32)
        piece = np.full((w, n), -1, np.int16)
        longest = np.ones(n, np.int8)
        pos, state = np.arange(n), np.zeros(n, np.int64)
        for k in range(w):
            ok = np.flatnonzero(pos + k < end.take(pos))
            pos, state = pos.take(ok), state.take(ok)
            c = ch.take(pos + k)
            known = np.flatnonzero(c >= 0)
            pos, state, c = pos.take(known), state.take(known), c.take(known)
            state = v.walk(state * CHARS + c).astype(np.int64) if k else v.root[c]
            known = np.flatnonzero(state >= 0)
            pos, state = pos.take(known), state.take(known)
            if not len(pos):
                break
            ends = v.ends.take(state)
            full = np.flatnonzero(ends >= 0)
            here, ends = pos.take(full), ends.take(full)
            score[k][here] = v.logp.take(ends)
            piece[k][here] = ends
            longest[here] = k + 1
        alone = np.flatnonzero(np.isneginf(score[0]))
        size = 1 + (code[alone] > 0x7F) + (code[alone] > 0x7FF) + (code[alone] > 0xFFFF)
        score[0][alone] = size * v.byte_logp
        one = alone[size == 1]
        piece[0][one] = v.ascii_id[code[one]]
        # Backward sums by distance from the unit's end: all units take a step at once.
        far = (end - np.arange(n)).astype(np.int32)
        most = int(far.max())
        order = np.argsort(far.astype(np.uint16) if most < 1 << 16 else far, kind="stable")
        cuts = np.searchsorted(far.take(order), np.arange(1, most + 2))
        beta = np.zeros(n + w + 1, np.float32)
        cum = np.ones((NARROW, n), np.float32)
        apart = np.flatnonzero(longest > NARROW)
        slot = np.full(n, -1, np.int32)
        slot[apart] = np.arange(len(apart))
        far_cum = np.ones((len(apart), w), np.float32)
        for d in range(1, len(cuts)):
            group = order[cuts[d - 1] : cuts[d]]
            # Most characters begin short pieces only; the few others are worked on apart, at full width.
            short = longest.take(group) <= SHORT
            for rows, most in ((group[short], SHORT), (group[~short], w)):
                if not len(rows):
                    continue
                m = min(d, most)
                s = score[:m].take(rows, axis=1)
                for j in range(m - (m == d)):
                    s[j] += beta.take(rows + (j + 1))
                top = s.max(axis=0)
                s -= top
                np.exp(s, out=s)
                np.cumsum(s, axis=0, out=s)
                beta[rows] = top + np.log(s[-1])
                s /= s[-1].copy()
                # Beyond the last reachable length everything is one, and rounding never hides it.
                s[-1] = 1.0
                for j in range(min(m, NARROW)):
                    cum[j][rows] = s[j]
                if most > SHORT and len(long := np.flatnonzero(slot[rows] >= 0)):
                    far_cum[slot[rows[long]], :m] = s[:, long].T
        self.cum[at : at + n], self.piece[at : at + n] = cum.T, piece[:NARROW].T
        self.far[at : at + n] = np.where(slot >= 0, slot + len(self.far_cum), -1)
        self.far_cum, self.far_piece = np.concatenate([self.far_cum, far_cum]), np.concatenate([self.far_piece, piece[:, apart].T])
        self.used = at + n

    def chances(self, p: int) -> list[float]:
        """The chance of each length at a character; lengths beyond ``NARROW`` only where there are any."""
        i = self.far[p]
        row = (self.far_cum[i] if i >= 0 else self.cum[p]).tolist()
        return [row[0], *map(sub, row[1:], row)]

    def id_of(self, p: int, size: int) -> int:
        """Piece id of an edge; -1 for the bytes of an unknown character."""
        return int(self.piece[p, size] if size < NARROW else self.far_piece[self.far[p], size])


@lru_cache(maxsize=1)
def lattices(path: str) -> Lattices:
    """A worker's store: it outlives a task, so frequent units are built once a worker. It changes no result."""
    return Lattices(vocabulary(path))


MASK = (1 << 64) - 1
#: Fixed multipliers of the mixing function.
STEP, FIRST, SECOND = 0x9E3779B97F4A7C15, 0xBF58476D1CE4E5B9, 0x94D049BB133111EB


def mixed(x: np.ndarray) -> np.ndarray:
    """A 64-bit finaliser, in place."""
    x ^= x >> np.uint64(30)
    x *= np.uint64(FIRST)
    x ^= x >> np.uint64(27)
    x *= np.uint64(SECOND)
    x ^= x >> np.uint64(31)
    return x


def mixed_one(x: int) -> int:
    x &= MASK
    x = (x ^ (x >> 30)) * FIRST & MASK
    x = (x ^ (x >> 27)) * SECOND & MASK
    return x ^ (x >> 31)


#: An edge drawn: chance, piece id (-1 for the bytes of an unknown character), length - 1.
EDGE = np.dtype([("chance", "<f4"), ("id", "<i2"), ("size", "u1"), ("", "u1")])


def draw(lat: Lattices, pos: np.ndarray, words: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Exact draws from each position to its unit's end: where the edges of each position begin (and all end), and the edges.

    The random word of a step is a function of (word, step) alone.
    """
    n = len(pos)
    base = mixed(words)
    drawn, owner = [], []
    live, p = np.arange(n), pos
    row = np.arange(0, n * NARROW, NARROW)
    count = np.zeros(n, np.int64)
    pieces = lat.piece.reshape(-1)
    while len(p):
        u = mixed((base.take(live) if owner else base) + np.uint64((len(owner) + 1) * STEP & MASK))
        # 23 bits and a half: exact in single precision, so never one.
        u = (u >> np.uint64(41)).astype(np.float32)
        u += np.float32(0.5)
        u *= np.float32(2.0**-23)
        rows = lat.cum.take(p, axis=0)
        # One byte a comparison: their number is the bits set in the row's word.
        k = np.bitwise_count((rows <= u[:, None]).view(np.uint64)[:, 0])
        long = np.flatnonzero(k == NARROW)
        k[long] = NARROW - 1
        flat, i = rows.reshape(-1), row[: len(p)] + k
        q = flat.take(i)
        i -= 1
        # A first length has nothing below it; the entry before it belongs to another row.
        q -= flat.take(i) * (k > 0)
        edge = np.zeros(len(p), EDGE)
        edge["id"] = pieces.take(p * NARROW + k)
        if len(long):
            far = lat.far[p[long]]
            wide = lat.far_cum[far]
            longer = np.minimum((wide <= u[long, None]).sum(axis=1), wide.shape[1] - 1)
            j = np.arange(len(long))
            k[long] = longer
            q[long] = wide[j, longer] - wide[j, longer - 1]
            edge["id"][long] = lat.far_piece[far, longer]
        edge["chance"], edge["size"] = q, k
        owner.append(live)
        drawn.append(edge)
        count[live] = len(owner)
        after = p + k
        after += 1
        going = np.flatnonzero(after < lat.end.take(p))
        live, p = live.take(going), after.take(going)
    first = np.zeros(n + 1, np.int64)
    np.cumsum(count, out=first[1:])
    out = np.empty(int(first[-1]), np.uint64)
    for t, (o, edge) in enumerate(zip(owner, drawn, strict=True)):
        to = first.take(o)
        to += t
        out[to] = edge.view(np.uint64)
    return first, out.view(EDGE)


class Drawn:
    """The edges that one pop draws for all texts of a slice, side by side, with what is derived from them."""

    def __init__(self, lat: Lattices, pos: np.ndarray, words: np.ndarray):
        self.lat, self.pos = lat, pos
        #: Where each position's edges begin.
        self.first, edges = draw(lat, pos, words)
        self.size = edges["size"]
        self.cost = np.zeros(len(edges) + 1)
        np.cumsum(-np.log(np.maximum(edges["chance"], np.float32(1e-30))), dtype=np.float64, out=self.cost[1:])
        self.ids = edges["id"].astype(np.int32)
        self.unknown = np.flatnonzero(self.ids < 0)
        # Decoded at once; unknown characters are spelt later, by text.
        there = np.where(self.ids < 0, len(lat.v.surface), self.ids) if len(self.unknown) else self.ids
        decoded = lat.v.decoder.take(pa.array(there))
        _, offsets, data = decoded.buffers()
        self.offsets = np.frombuffer(offsets, np.int32)[decoded.offset : decoded.offset + len(there) + 1]
        self.data = memoryview(data) if data else memoryview(b"")


class Path:
    """One segmentation: a parent's first ``kept`` edges (counted from the text's begin), the piece ``left`` by which it leaves
    the parent, and the edges ``begin`` to ``end`` of those drawn together, whose heads are ``head`` on; the first is of unit ``unit``.

    ``cost``: the log chance up to an edge, negated, as a running sum that is right but for ``base``.
    """

    __slots__ = ("base", "begin", "drawn", "end", "head", "heads", "ids", "kept", "ok", "parent", "unit", "written")

    def __init__(self, drawn: Drawn, head: int, heads: int, unit: int, base: float):
        self.drawn, self.head, self.heads, self.unit = drawn, head, heads, unit
        self.begin, self.end = int(drawn.first[head]), int(drawn.first[head + heads])
        self.base = base - float(drawn.cost[self.begin])

    def cost(self, edge: int) -> float:
        return self.base + float(self.drawn.cost[edge])

    def head_of(self, edge: int) -> int:
        """The head that an edge was drawn from; heads without edges do not exist."""
        return self.head + int(self.drawn.first[self.head : self.head + self.heads].searchsorted(edge, "right")) - 1

    def place(self, edge: int) -> int:
        """The lattice position where an edge begins."""
        h = self.head_of(edge)
        first = int(self.drawn.first[h])
        return int(self.drawn.pos[h]) + edge - first + sum(self.drawn.size[first:edge].tolist())

    def places(self) -> list[int]:
        """Positions of all edges; the parent is left where its own edge began."""
        own = [self.place(e) for e in range(self.begin, self.end)]
        return own if self.parent is None else self.parent.places()[: self.kept + 1] + own


def _truncated(location: float, bound: float, u: float) -> float:
    """A Gumbel variate with this location, given that it is below ``bound``."""
    if math.isinf(bound):
        return location - math.log(-math.log(u))
    gap = location - bound
    return location - (gap + math.log1p(-math.log(u) * math.exp(-gap)) if gap > 0 else math.log(math.exp(gap) - math.log(u)))


def _minus(a: float, b: float) -> float:
    """log(exp(a) - exp(b)), or -inf."""
    return a + math.log(-math.expm1(b - a)) if b < a - 1e-12 else -math.inf


class Search:
    """Agenda of one text. Sets are ('range', path, a, b): segmentations that leave ``path`` at an edge in [a, b); or
    ('node', path, depth, taken): those that follow ``path`` up to ``depth`` and go on by an edge not taken."""

    def __init__(self, key: int):
        self.key, self.heap, self.count = mixed_one(key + FIRST), [], 0

    def _u(self) -> float:
        self.count += 1
        return ((mixed_one(self.key + self.count * STEP) >> 11) + 0.5) * 2.0**-53

    def push(self, bound: float, mass: float, item: tuple) -> None:
        if mass > -math.inf:
            heapq.heappush(self.heap, (-_truncated(mass, bound, self._u()), self.count, item))

    def push_range(self, bound: float, path: Path, a: int, b: int) -> None:
        if a < b:
            self.push(bound, _minus(-path.cost(a), -path.cost(b)), ("range", path, a, b))

    def push_node(self, bound: float, row: list[float], path: Path, edge: int, taken: frozenset[int]) -> None:
        """``row``: the chances of all lengths there."""
        left = 1.0 - sum([row[k] for k in taken])
        if left > 1e-6 and len(taken) < sum([x > 0 for x in row]):
            self.push(bound, math.log(left) - path.cost(edge), ("node", path, edge, taken))

    def branch(self, lat: Lattices) -> tuple[float, Path, int, int, int, float] | None:
        """Pop the best set: (perturbed value, path, edge, its position, length - 1 taken there, its chance); what else the set holds goes back."""
        if not self.heap:
            return None
        negative, _, item = heapq.heappop(self.heap)
        bound, path = -negative, item[1]
        if item[0] == "range":
            a, b = item[2], item[3]
            low = float(path.drawn.cost[a])
            v = self._u() * -math.expm1(low - float(path.drawn.cost[b]))
            edge = a + min(int(path.drawn.cost[a + 1 : b + 1].searchsorted(low - math.log1p(-v))), b - a - 1)
            row = lat.chances(at := path.place(edge))
            while sum([x > 0 for x in row]) < 2:
                # No other edge leaves here: its mass is rounding.
                edge = edge - 1 if edge > a else b - 1
                row = lat.chances(at := path.place(edge))
            taken = frozenset((int(path.drawn.size[edge]),))
            self.push_range(bound, path, a, edge)
            self.push_range(bound, path, edge + 1, b)
        else:
            edge, taken = item[2], item[3]
            row = lat.chances(at := path.place(edge))
        c = list(accumulate([0.0 if k in taken else x for k, x in enumerate(row)]))
        # Beyond the last length that is left the sums stay, so they end there.
        k = min(bisect_right(c, self._u() * c[-1]), c.index(c[-1]))
        self.push_node(bound, row, path, edge, taken | {k})
        return bound, path, edge, at, k, row[k]


class Complete:
    """The lattice of one whole text in double precision, with log weights throughout."""

    def __init__(self, v: Vocabulary, text: str):
        self.ends: list[list[tuple[int, float, list[int]]]] = []
        for unit in map(unit_of, units_of(text) if text else []):
            at = len(self.ends)
            for p in range(len(unit)):
                edges, state = [], 0
                for k in range(min(v.width, len(unit) - p)):
                    c = int(v.char[ord(unit[p + k])])
                    state = -1 if c < 0 else int(v.root[c]) if k == 0 else int(v.walk(np.array([state * CHARS + c], np.int64))[0])
                    if state < 0:
                        break
                    if (piece := int(v.ends[state])) >= 0:
                        edges.append((at + p + k + 1, float(v.logp[piece]), [piece]))
                if not edges or edges[0][0] > at + p + 1:
                    spelt = [v.byte_id[b] for b in unit[p].encode("utf-8", "surrogatepass")]
                    edges.insert(0, (at + p + 1, len(spelt) * v.byte_logp, spelt))
                self.ends.append(edges)
        self.beta = [0.0] * (len(self.ends) + 1)
        for p in range(len(self.ends) - 1, -1, -1):
            weights = [w + self.beta[e] for e, w, _ in self.ends[p]]
            top = max(weights)
            self.beta[p] = top + math.log(math.fsum(math.exp(w - top) for w in weights))


def exhaustive(v: Vocabulary, text: str, key: int, k: int) -> list[tuple[float, float, float, np.ndarray]]:
    """As ``sample_slice`` for one text: prefixes are split edge by edge, the largest of the parts keeping the prefix's perturbed value."""
    whole, draws = Complete(v, text), Search(key ^ FIRST)
    heap: list[tuple] = [(-_truncated(0.0, math.inf, draws._u()), 0, 0, 0.0, None)]
    rows, made = [], 1
    while heap and len(rows) < k:
        negative, _, p, weight, trail = heapq.heappop(heap)
        if p == len(whole.ends):
            ids: list[int] = []
            while trail:
                ids[:0] = trail[1]
                trail = trail[0]
            rows.append((weight - whole.beta[0], -negative, np.array(ids, np.uint32)))
            continue
        bound, edges = -negative, whole.ends[p]
        mass = [weight + w + whole.beta[e] - whole.beta[0] for e, w, _ in edges]
        value = [m - math.log(-math.log(draws._u())) for m in mass]
        top = max(value)
        for (e, w, ids), x in zip(edges, value, strict=True):
            # Given that the largest of the parts equals the bound.
            gap = bound - x + (math.log(-math.expm1(x - top)) if x < top else -math.inf)
            x = bound if x == top else bound - max(0.0, gap) - math.log1p(math.exp(-abs(gap)))
            heapq.heappush(heap, (-x, made, e, weight + w, (trail, ids)))
            made += 1
    if not heap:
        return [(phi, x, 1.0, ids) for phi, x, ids in rows]
    threshold = -heap[0][0]
    return [(phi, x, -math.expm1(-math.exp(min(700.0, phi - threshold))), ids) for phi, x, ids in rows]


def sample_slice(lat: Lattices, texts: list[str], keys: np.ndarray, k: int) -> list[list[tuple[float, float, float, np.ndarray, bool]]]:
    """Per text up to ``k`` of (log probability, perturbed value, inclusion, ids, whether they decode to the text), best perturbed first."""
    lists = [units_of(t) if t else [] for t in texts]
    begins = lat.places(lists)
    sizes = np.array([len(x) for x in lists], np.int64)
    offset = np.concatenate([[0], np.cumsum(sizes)])
    number = np.arange(len(begins)) - np.repeat(offset[:-1], sizes)
    words = np.repeat(keys, sizes) + number.astype(np.uint64) * np.uint64(STEP)
    searches = [Search(int(x)) for x in keys]
    paths: list[list[tuple[float, Path]]] = [[] for _ in texts]
    offset = offset.tolist()
    # Text, perturbed value, parent, edge of the parent, its position, length - 1 taken there and its chance.
    todo: list[tuple[int, float, Path | None, int, int, int, float]] = [(i, 0.0, None, 0, 0, 0, 0.0) for i in range(len(texts)) if lists[i]]
    for pop in range(k):
        if not todo:
            break
        low, high, units, inside, starts = [], [], [], [], []
        for i, _, path, edge, at, size, _ in todo:
            unit = 0
            if path is not None:
                unit = path.unit + path.head_of(edge) - path.head
                after = at + size + 1
                if after < lat.end[at]:
                    inside.append(len(low))
                    starts.append(after)
                else:
                    unit += 1
            units.append(unit)
            low.append(offset[i] + unit)
            high.append(offset[i + 1])
        heads = np.array(high) - low
        bounds = np.concatenate([[0], np.cumsum(heads)])
        here = np.arange(bounds[-1]) + np.repeat(low - bounds[:-1], heads)
        pos = begins.take(here)
        pos[bounds[inside]] = starts
        drawn = Drawn(lat, pos, words.take(here) + np.uint64((pop + 1) * SECOND & MASK))
        following = []
        for j, (i, bound, path, edge, at, size, chance) in enumerate(todo):
            base = 0.0 if path is None else path.cost(edge) - math.log(max(1e-30, chance))
            new = Path(drawn, int(bounds[j]), int(heads[j]), units[j], base)
            _write(new, path, edge, -2 if path is None else lat.id_of(at, size), texts[i])
            if path is None:
                bound = _truncated(0.0, math.inf, searches[i]._u())
            paths[i].append((bound, new))
            searches[i].push_range(bound, new, new.begin, new.end)
            if pop + 1 < k and (found := searches[i].branch(lat)):
                following.append((i, *found))
        todo = following
    out = []
    for i, t in enumerate(texts):
        if not lists[i]:
            out.append([(0.0, 0.0, 1.0, np.zeros(0, np.uint32), True)])
            continue
        heap = searches[i].heap
        if not heap:
            out.append([(*x, decode(lat.v, x[3]) == t.replace(BLANK, " ")) for x in exhaustive(lat.v, t, int(keys[i]), k)])
            continue
        threshold = -heap[0][0]
        rows = []
        for bound, path in paths[i]:
            phi = -path.cost(path.end)
            inclusion = -math.expm1(-math.exp(min(700.0, phi - threshold)))
            rows.append((phi, bound, inclusion, *path.written))
        out.append(rows)
    return out


def _write(path: Path, parent: Path | None, edge: int, left: int, text: str) -> None:
    """Keep a segmentation's ids, and whether they decode to ``text``. ``edge``: where it leaves its parent; ``left``: by which piece."""
    drawn, path.parent, path.ok = path.drawn, parent, None
    lat, offsets = drawn.lat, drawn.offsets
    if parent is None:
        path.kept, path.ids = 0, drawn.ids[path.begin : path.end]
        whole, at = (BLANK + text.replace(" ", BLANK)).encode("utf-8", "surrogatepass"), 0
    else:
        path.kept = len(parent.ids) - (parent.end - edge)
        path.ids = np.empty(path.kept + 1 + path.end - path.begin, np.int32)
        path.ids[: path.kept], path.ids[path.kept], path.ids[path.kept + 1 :] = parent.ids[: path.kept], left, drawn.ids[path.begin : path.end]
        if parent.ok:
            # What a parent that decodes to the text has before the edge does so too.
            whole, at = parent.ok[0], parent.ok[1] + int(parent.drawn.offsets[edge])
    known = left != -1 and not (len(drawn.unknown) and np.diff(drawn.unknown.searchsorted((path.begin, path.end)))[0])
    if known and (parent is None or parent.ok):
        piece = lat.v.surface[left] if parent is not None else b""
        x, y = int(offsets[path.begin]), int(offsets[path.end])
        if at + len(piece) + y - x == len(whole) and whole.startswith(piece, at) and whole.endswith(drawn.data[x:y]):
            path.ok = whole, at + len(piece) - x
            path.written = path.ids.view(np.uint32), True
            return
    ids: list[int] = path.ids.tolist()
    if -1 in ids:
        spread: list[int] = []
        for i, p in zip(ids, path.places(), strict=True):
            spread += [i] if i >= 0 else [lat.v.byte_id[b] for b in chr(int(lat.code[p])).encode("utf-8", "surrogatepass")]
        ids = spread
    path.written = np.array(ids, np.uint32), decode(lat.v, ids) == text.replace(BLANK, " ")


def decode(v: Vocabulary, ids: np.ndarray | list[int]) -> str:
    """Text of ``ids``: surfaces joined, blanks restored, the leading one dropped."""
    joined = b"".join(v.pieces[np.asarray(ids, np.int64)].tolist()).decode("utf-8", "replace").replace(BLANK, " ")
    return joined[1:] if joined.startswith(" ") else joined


def encode(docs: DataFrame, model: str) -> DataFrame:
    """(doc_id, ids): the model's own best encoding."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sp = vocabulary(model).sp
        for b in batches:
            ids = sp.encode(b.column(1).to_pylist(), num_threads=1)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(ids, pa.list_(pa.int32()))], names=["doc_id", "ids"])

    return docs.select("doc_id", text_of(docs).alias("text")).mapInArrow(run, f"doc_id {kind}, ids array<int>")


def sample(docs: DataFrame, model: str, k: int = 2, seed: int = 0, with_ids: bool = True) -> DataFrame:
    """One row per document and sample: sample_no, log_prob, perturbed, inclusion, n_pieces, ids_crc32, round_trip (and ids)."""
    kind = docs.schema["doc_id"].dataType.simpleString()

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lat = lattices(model)
        for b in batches:
            names, texts = b.column(0).to_pylist(), b.column(1)
            at = 0
            while at < b.num_rows:
                part: list[str] = []
                size = 0
                while at + len(part) < b.num_rows and (size < SLICE or not part):
                    part.append(texts[at + len(part)].as_py())
                    size += len(part[-1])
                own = names[at : at + len(part)]
                keys = np.array([xxh64_intdigest(f"{seed}:{d}".encode(), 42) for d in own], np.uint64)
                rows = []
                for d, found in zip(own, sample_slice(lat, part, keys, k), strict=True):
                    for j, (phi, g, pi, ids, same) in enumerate(found):
                        row = (d, j, phi, g, pi, len(ids), zlib.crc32(ids.astype("<u4", copy=False)), same)
                        rows.append((*row, ids.astype(np.int32)) if with_ids else row)
                cols = list(zip(*rows, strict=True))
                kinds = [b.column(0).type, pa.int32(), pa.float64(), pa.float64(), pa.float64(), pa.int64(), pa.int64(), pa.bool_(), pa.list_(pa.int32())]
                labels = ["doc_id", "sample_no", "log_prob", "perturbed", "inclusion", "n_pieces", "ids_crc32", "round_trip", "ids"]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, kinds, strict=False)], names=labels[: len(cols)])
                at += len(part)

    schema = f"doc_id {kind}, sample_no int, log_prob double, perturbed double, inclusion double, n_pieces bigint, ids_crc32 bigint, round_trip boolean"
    return docs.select("doc_id", text_of(docs).alias("text")).mapInArrow(run, schema + (", ids array<int>" if with_ids else ""))


def model_path() -> str:
    """Where the public vocabulary file of the registered query lies."""
    from evenmine._tokenizer_assets import path

    return path("piece_bpe_32k.model")


#: Samples a document in the registered query: enough that the agenda is searched at several levels, not split once.
QUERY_K = 8


def query(spark, sf_dir: str) -> DataFrame:
    return sample(spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text"), model_path(), QUERY_K, with_ids=False)
