"""Value digests on the driver: selectivity, fusion, coarsening, bytes and products of selectivities.

Histogram for numbers, substring tree for strings, head/tail digest for texts, and Empty for clusters without values. Each is
small (bounded by the value budget of a synopsis) and immutable. A new value type is one more subclass.
"""

from __future__ import annotations

import bisect
import heapq
from array import array
from collections.abc import Callable, Iterator
from dataclasses import dataclass, field
from functools import cached_property

import numpy as np

from .vocabulary import Runs, Vocabulary

BUCKET, SUBSTRING, HEAD, RUN, TAIL = 8, 9, 8, 8, 8

#: One step of coarsening: its loss in an element with one child, the bytes it saves, and the digest behind it (to be asked
#: for before the next step).
Step = tuple[float, int, Callable[[], "Digest"]]


class Digest:
    def selectivity(self, pred) -> float:
        raise NotImplementedError

    def fuse(self, n: float, other: Digest, m: float) -> Digest:
        raise NotImplementedError

    def coarsenings(self, b: int = 1) -> Iterator[Step]:
        """All steps of b units each, one after the other, each the cheapest at its turn."""
        return iter(())

    def next_step(self, b: int = 1) -> tuple[Digest, int] | None:
        """The digest after its cheapest step and the bytes saved; None if it cannot shrink."""
        step = next(self.coarsenings(b), None)
        return step and (step[2](), step[1])

    def coarsened(self, steps: int, b: int = 1) -> Digest:
        """The digest after a number of steps."""
        d = self
        for n, step in enumerate(self.coarsenings(b), 1):
            if n == steps:
                return step[2]()
        return d

    def bare(self) -> Digest:
        """What of it is needed to coarsen it elsewhere."""
        return self

    def nbytes(self) -> int:
        return 0

    def lossless_bytes(self) -> int:
        """Bytes that no step can save."""
        return 0

    def products(self, other: Digest) -> tuple[float, float, float]:
        """Sums over the probes of both of sigma_x^2, sigma_x sigma_y and sigma_y^2."""
        raise NotImplementedError

    def probes(self) -> int:
        return 1


class Empty(Digest):
    """No values, or none summarised: one trivial probe, always true. Fused with a digest, that digest stands for both."""

    def selectivity(self, pred) -> float:
        return 0.0

    def fuse(self, n, other, m):
        return other

    def products(self, other):
        return 1.0, 1.0, 1.0


def _line_products(cuts: np.ndarray, x: np.ndarray, y: np.ndarray) -> tuple[float, float, float]:
    """Sums over all integers of x^2, xy and y^2, for prefix selectivities that are linear between cuts: arithmetic series."""
    w = np.diff(cuts)
    s1, s2 = w * (w + 1) / 2, w * (w + 1) * (2 * w + 1) / 6
    dx, dy = np.diff(x) / w, np.diff(y) / w
    dot = lambda p, e, r, f: float((w * p * r + (p * f + e * r) * s1 + e * f * s2).sum())
    x, y = x[:-1], y[:-1]
    return dot(x, dx, x, dx), dot(x, dx, y, dy), dot(y, dy, y, dy)


@dataclass(frozen=True)
class Histogram(Digest):
    """Buckets (lo, hi, mass) in order, uniform inside."""

    buckets: tuple[tuple[int, int, float], ...]

    @cached_property
    def total(self) -> float:
        return sum(m for _, _, m in self.buckets)

    @cached_property
    def _steps(self) -> tuple[list[int], list[float]]:
        sums = [0.0]
        for _, _, m in self.buckets:
            sums.append(sums[-1] + m)
        return [lo for lo, _, _ in self.buckets], sums

    def upto(self, v: float) -> float:
        """Mass of the values up to v."""
        starts, sums = self._steps
        i = bisect.bisect_right(starts, v) - 1
        if i < 0:
            return 0.0
        lo, hi, m = self.buckets[i]
        return sums[i] + (m if v >= hi else m * (v - lo + 1) / (hi - lo + 1))

    def mass(self, low: float, high: float) -> float:
        return max(0.0, self.upto(high) - self.upto(low - 1)) if low <= high else 0.0

    def selectivity(self, pred) -> float:
        low, high = pred.args
        return self.mass(float("-inf") if low is None else low, float("inf") if high is None else high) / self.total if self.total else 0.0

    @cached_property
    def _line(self) -> tuple[np.ndarray, np.ndarray]:
        """Points and mass of the values before them: the cumulative mass is linear in between."""
        ends = np.array([(lo, hi + 1) for lo, hi, _ in self.buckets], float)
        sums = np.concatenate([[0.0], np.cumsum([m for _, _, m in self.buckets])])
        return ends.ravel(), np.column_stack([sums[:-1], sums[1:]]).ravel()

    def _aligned(self, other: Histogram) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """Edges of either, and the cumulative mass of both before each."""
        cuts = np.unique(np.concatenate([self._line[0], other._line[0]]))
        return cuts, np.interp(cuts, *self._line), np.interp(cuts, *other._line)

    def fuse(self, n, other, m):
        if isinstance(other, Empty):
            return self
        if not self.buckets or not other.buckets:
            return self if self.buckets else other
        cuts, x, y = self._aligned(other)
        mass = np.diff(x) + np.diff(y)
        return Histogram(tuple((int(a), int(b) - 1, float(v)) for a, b, v in zip(cuts[:-1], cuts[1:], mass, strict=True) if v > 0))

    def nbytes(self):
        return BUCKET * len(self.buckets)

    def probes(self):
        return self.buckets[-1][1] - self.buckets[0][0] + 1 if self.buckets else 1

    def products(self, other):
        """Prefix ranges [.., h] for every h of the hull: sigma is linear in h inside an aligned segment."""
        if not self.buckets or not other.buckets:
            return float(bool(self.buckets)), 0.0, float(bool(other.buckets))
        cuts, x, y = self._aligned(other)
        return _line_products(cuts, x / (self.total or 1.0), y / (other.total or 1.0))

    def joined(self, i: int) -> Histogram:
        """Bucket i and the next as one."""
        b = self.buckets
        return Histogram((*b[:i], (b[i][0], b[i + 1][1], b[i][2] + b[i + 1][2]), *b[i + 2 :]))

    def join_loss(self, i: int) -> float:
        """Squared change over prefix ranges: only those that end inside the two buckets change."""
        return self._pair_loss(self.buckets[i], self.buckets[i + 1])

    def coarsenings(self, b=1):
        """Joins b adjacent pairs a step, found in a heap; a join changes the losses of its own two pairs only."""
        left = dict(enumerate(self.buckets))  # by number of the first bucket in it
        after = {i: i + 1 for i in range(len(left) - 1)}
        before = {i + 1: i for i in range(len(left) - 1)}
        loss = lambda i: self._pair_loss(left[i], left[after[i]])
        heap, stamp = [(loss(i), i, 0) for i in after], dict.fromkeys(left, 0)
        heapq.heapify(heap)
        while len(left) > 1:
            delta, n = 0.0, 0
            while n < b and len(left) > 1:
                d, i, at = heapq.heappop(heap)
                if at != stamp.get(i):
                    continue
                j, delta, n = after.pop(i), delta + d, n + 1
                left[i] = (left[i][0], left[j][1], left[i][2] + left[j][2])
                del left[j], stamp[j]
                before.pop(j)
                if j in after:
                    after[i] = after.pop(j)
                    before[after[i]] = i
                for k in (i, before.get(i)):
                    if k is not None:
                        stamp[k] += 1
                        if k in after:
                            heapq.heappush(heap, (loss(k), k, stamp[k]))
            yield delta, BUCKET * n, lambda: Histogram(tuple(left[i] for i in sorted(left)))

    def _pair_loss(self, x: tuple, y: tuple) -> float:
        two = Histogram((x, y))
        xx, xy, yy = two.products(two.joined(0))
        return max(0.0, xx - 2 * xy + yy) * (two.total / (self.total or 1.0)) ** 2


def _small(counts: np.ndarray) -> np.ndarray:
    """Whole counts in four bytes each."""
    least = counts.astype(np.uint32) if len(counts) and 0 <= counts.min() and counts.max() < 2**32 else counts
    return least if (least == counts).all() else counts


MOST_OPEN = 400_000  # substrings of trees that are held as dictionaries at a time; the others stay packed
MOST_MEMO = 100_000  # estimates that an open tree remembers


class _Open:
    """Trees held as dictionaries, first opened first closed; the two last opened always stay."""

    def __init__(self) -> None:
        self.trees: list[SubstringTree] = []
        self.size = 0

    def add(self, tree: SubstringTree) -> None:
        self.trees.append(tree)
        self.size += len(tree)
        while self.size > MOST_OPEN and len(self.trees) > 2:
            old = self.trees.pop(0)
            self.size -= len(old)
            old.close()


_open = _Open()


class SubstringTree(Digest):
    """Counts of the strings that hold a substring; symbols are never dropped. closure: closed (neither longer neighbour kept) or
    prefix (no right extension kept) says what may be pruned; mode: overlap or independent says how gaps are estimated.

    Substrings are held by length as one text, with an array of counts, which takes a fraction of a dictionary.
    """

    def __init__(self, counts: dict[str, float], total: float = 0.0, closure: str = "closed", mode: str = "overlap") -> None:
        by: dict[int, list[str]] = {}
        for k in counts:
            by.setdefault(len(k), []).append(k)
        self._set([(n, "".join(ks), np.array([counts[k] for k in ks], float)) for n, ks in sorted(by.items())], total, closure, mode)

    @classmethod
    def packed(cls, parts: list[tuple[int, str, np.ndarray]], total: float, closure: str = "closed", mode: str = "overlap") -> SubstringTree:
        """From (length, substrings of that length one after the other, their counts), each length above 0 once."""
        tree = cls.__new__(cls)
        tree._set(sorted(parts, key=lambda x: x[0]), total, closure, mode)
        return tree

    def _set(self, parts: list[tuple], total: float, closure: str, mode: str) -> None:
        self._parts = [(n, text, _small(c)) for n, text, c in parts]
        self._size = sum(len(c) for _, _, c in self._parts)
        self.total, self.closure, self.mode = total, closure, mode
        self._counts: dict[str, float] | None = None
        self._memo: dict[str, float] = {}

    def __len__(self) -> int:
        return self._size

    def __bool__(self) -> bool:
        return True

    def __eq__(self, other) -> bool:
        return isinstance(other, SubstringTree) and (self.total, self.closure, self.mode) == (other.total, other.closure, other.mode) and self._unpacked() == other._unpacked()

    def __hash__(self) -> int:
        return hash((self.total, self.closure, self.mode))

    def __getstate__(self) -> dict:
        return self.__dict__ | {"_counts": None, "_memo": {}}

    def _unpacked(self) -> dict[str, float]:
        out: dict[str, float] = {}
        for n, text, c in self._parts:
            keys = (text[i : i + n] for i in range(0, len(text), n)) if n else ("",)
            out.update(zip(keys, c.astype(float).tolist(), strict=True))
        return out

    @property
    def counts(self) -> dict[str, float]:
        """Substring to count; to be read only."""
        c = self._counts
        if c is None:
            c = self._counts = self._unpacked()
            _open.add(self)
        return c

    def close(self) -> None:
        self._counts, self._memo = None, {}

    @cached_property
    def symbols(self) -> frozenset[str]:
        return frozenset(x for n, text, _ in self._parts if n == 1 for x in text)

    def count(self, s: str, skip: str | None = None) -> float:
        """Stored count, or the maximal-overlap Markov estimate; 0 for an unseen symbol. skip: a substring treated as not stored."""
        c = self.counts
        if s in c and s != skip:
            return c[s]
        if skip is not None:
            return self._markov(s, skip)
        if s not in self._memo:
            if len(self._memo) >= MOST_MEMO:
                self._memo.clear()
            self._memo[s] = self._markov(s, None)
        return self._memo[s]

    def _markov(self, s: str, skip: str | None) -> float:
        """Longest stored pieces from left to right, each given its overlap with the one before. Stored pieces from one place on are
        stored at every shorter length too, so each is found by growing it."""
        c = self.counts
        if not s:
            return self.total
        for ch in s:
            if ch not in c:
                return 0.0
        est, at, end, n = self.total, 0, 0, len(s)
        while end < n:
            j = end + 1
            piece = s[at:j]
            if piece not in c or piece == skip:
                at += 1
                continue
            while j < n and (longer := s[at : j + 1]) in c and longer != skip:
                piece, j = longer, j + 1
            if end == 0:
                est = c[piece]
            elif self.mode == "independent" or at >= end:
                est *= c.get(s[end:j], c[piece]) / self.total
            else:
                over = c.get(s[at:end], 0.0)
                est *= c[piece] / over if over else 0.0
            at, end = (j if self.mode == "independent" else at + 1), j
        return est

    def selectivity(self, pred) -> float:
        return min(1.0, self.count(pred.args[0]) / self.total) if self.total else 0.0

    def fuse(self, n, other, m):
        if isinstance(other, Empty):
            return self
        keys = {*self.counts, *other.counts}
        return SubstringTree({k: self.counts.get(k, 0.0) + other.counts.get(k, 0.0) for k in keys}, self.total + other.total, self.closure, self.mode)

    def nbytes(self):
        return SUBSTRING * len(self)

    def probes(self):
        return max(1, len(self))

    def products(self, other):
        xx = xy = yy = 0.0
        for k in {*self.counts, *other.counts}:
            x, y = self.count(k) / (self.total or 1.0), other.count(k) / (other.total or 1.0)
            xx, xy, yy = xx + x * x, xy + x * y, yy + y * y
        return xx, xy, yy

    def prunable(self) -> list[str]:
        inner = {k[:-1] for k in self.counts if len(k) > 1}
        if self.closure == "closed":
            inner |= {k[1:] for k in self.counts if len(k) > 1}
        return [k for k in self.counts if len(k) > 1 and k not in inner]

    def prune_error(self, s: str) -> float:
        return abs(self.counts[s] - self.count(s, skip=s))

    def coarsenings(self, b=1):
        """Prunes b substrings a step, those of least pruning error."""
        if b == 1:
            for n, loss in enumerate(self.curve[1], 1):
                yield float(loss), SUBSTRING, lambda n=n: self.coarsened(n)
            return
        counts: dict[str, float] = {}
        for loss, gone in self._pruned(b, counts):
            yield loss, SUBSTRING * len(gone), lambda: SubstringTree(dict(counts), self.total, self.closure, self.mode)

    def coarsened(self, steps, b=1):
        if b != 1:
            return super().coarsened(steps, b)
        order, _ = self.curve
        if not 0 < steps <= len(order):
            return self
        kept = np.ones(len(self), bool)
        kept[order[:steps]] = False
        parts, at = [], 0
        for n, text, c in self._parts:
            here = np.flatnonzero(kept[at : at + len(c)])
            at += len(c)
            if len(here):
                parts.append((n, "".join([text[i * n : i * n + n] for i in here.tolist()]), c[here]))
        return SubstringTree.packed(parts, self.total, self.closure, self.mode)

    @cached_property
    def curve(self) -> tuple[np.ndarray, np.ndarray]:
        """Numbers of the substrings in the order in which single steps prune them, and the loss of each step. Kept, as budgets and
        synopses that share the tree need the same."""
        number = {k: i for i, k in enumerate(self._unpacked())}
        order, losses = array("i"), array("d")
        for loss, gone in self._pruned(1, {}):
            order.append(number[gone[0]])
            losses.append(loss)
        return np.array(order, np.int32), np.array(losses, float)

    def has_curve(self) -> bool:
        return "curve" in self.__dict__

    def set_curve(self, curve: tuple[np.ndarray, np.ndarray]) -> None:
        """Takes a curve that was found elsewhere."""
        self.__dict__["curve"] = curve

    def _pruned(self, b: int, counts: dict[str, float]) -> Iterator[tuple[float, list[str]]]:
        """(loss, substrings) of each step; `counts` gets what is left. No longer substring holds one that may be pruned under `closed`, so
        errors in the heap stay true; under `prefix` they are taken again when popped."""
        counts.update(self._unpacked())
        d = SubstringTree({}, self.total, self.closure, self.mode)
        d._counts = counts
        longer: dict[str, int] = {}  # kept extensions that stand in the way
        neighbours = lambda k: {k[:-1], k[1:]} if self.closure == "closed" else {k[:-1]}
        for k in counts:
            if len(k) > 1:
                for p in neighbours(k):
                    longer[p] = longer.get(p, 0) + 1
        heap = [(d.prune_error(k), k) for k in counts if len(k) > 1 and not longer.get(k)]
        heapq.heapify(heap)
        while heap:
            gone = {}
            while heap and len(gone) < b:
                e, k = heapq.heappop(heap)
                if self.closure != "closed" and (now := d.prune_error(k)) > e:
                    heapq.heappush(heap, (now, k))
                    continue
                gone[k] = counts.pop(k)
                for p in neighbours(k):
                    longer[p] -= 1
                    if not longer[p] and len(p) > 1 and p in counts:
                        heapq.heappush(heap, (d.prune_error(p), p))
            delta = sum((c - d._markov(k, None)) ** 2 for k, c in gone.items()) / (self.total or 1.0) ** 2
            yield delta, list(gone)


@dataclass(frozen=True)
class Unread(Digest):
    """A histogram of k buckets that stays in a stored reference; twigs draw buckets by number."""

    owner: object
    cid: str
    k: int


@dataclass(frozen=True)
class HeadTail(Digest):
    """Exact fractions of head terms; for the other terms that occur, one average. Terms that do not occur are known: 0.

    Terms are ids of a vocabulary. runs holds the ids of all terms that occur, those of the head too, as runs of consecutive ids; ids fall
    with frequency, so runs are long where most terms are. encoding says how the 0/1 vector is charged: runs, bitmap (pages of
    bits) or least (the smaller).
    """

    head: dict[int, float] = field(hash=False)
    runs: Runs = Runs()
    average: float = 0.0
    words: Vocabulary | None = None
    encoding: str = "runs"

    @cached_property
    def tail_n(self) -> int:
        return self.runs.total - len(self.head)

    @cached_property
    def _head(self) -> tuple[np.ndarray, np.ndarray]:
        ids = np.array(sorted(self.head), np.int64)
        return ids, np.array([self.head[int(i)] for i in ids], float)

    def frequency(self, term: str) -> float:
        tid = self.words.id(term) if self.words else None
        return 0.0 if tid is None else self.of_id(tid)

    def of_id(self, tid: int) -> float:
        return self.head[tid] if tid in self.head else self.average if self.runs.holds(np.array([tid]))[0] else 0.0

    def _of(self, ids: np.ndarray) -> np.ndarray:
        own, f = self._head
        at = np.searchsorted(own, ids)
        hit = at < len(own)
        hit[hit] = own[at[hit]] == ids[hit]
        out = np.where(self.runs.holds(ids), self.average, 0.0)
        out[hit] = f[at[hit]]
        return out

    def selectivity(self, pred) -> float:
        fs = [self.frequency(t) for t in (pred.args if pred.op != "jaccard" else pred.args[:-1])]
        out = 1.0
        if pred.op == "has_terms":
            for f in fs:
                out *= f
            return out
        for f in fs:
            out *= 1 - f
        return out if pred.op == "no_terms" else 1 - out

    def fuse(self, n, other, m):
        if isinstance(other, Empty):
            return self
        ids = np.union1d(self._head[0], other._head[0])
        f = (n * self._of(ids) + m * other._of(ids)) / (n + m)
        runs = self.runs | other.runs
        rest = lambda d: d.runs.total - int(d.runs.holds(ids).sum())  # noqa: E731  terms of a side that stay in the tail
        tail = runs.total - len(ids)
        mass = (n * self.average * rest(self) + m * other.average * rest(other)) / (n + m)
        return HeadTail(dict(zip(ids.tolist(), f.tolist(), strict=True)), runs, mass / tail if tail else 0.0, self.words or other.words, self.encoding)

    def bare(self):
        return HeadTail(self.head, self.runs, self.average, None, self.encoding)

    def nbytes(self):
        if not self.runs.total:
            return 0
        bits = {"runs": RUN * len(self.runs), "bitmap": self.runs.bitmap_bytes()}
        return HEAD * len(self.head) + TAIL + bits.get(self.encoding, min(bits.values()))

    def lossless_bytes(self):
        return self.nbytes() - HEAD * len(self.head)

    def probes(self):
        return max(1, self.runs.total)

    def products(self, other):
        xx = float((self._head[1] ** 2).sum()) + self.tail_n * self.average**2
        yy = float((other._head[1] ** 2).sum()) + other.tail_n * other.average**2
        ids = np.union1d(self._head[0], other._head[0])
        both = self.runs.common(other.runs) - int((self.runs.holds(ids) & other.runs.holds(ids)).sum())
        return xx, float(self._of(ids) @ other._of(ids)) + self.average * other.average * both, yy

    def coarsenings(self, b=1):
        """Moves the b least frequent head terms into the tail, whose average takes them in."""
        order = sorted(self.head, key=lambda t: (self.head[t], -t))
        k, average = self.tail_n, self.average
        for i in range(0, len(order), b):
            down = [self.head[t] for t in order[i : i + b]]
            new = (k * average + sum(down)) / (k + len(down))
            delta = k * (average - new) ** 2 + sum((f - new) ** 2 for f in down)
            k, average = k + len(down), new
            yield delta, HEAD * len(down), lambda at=i + len(down), new=new: HeadTail({t: self.head[t] for t in order[at:]}, self.runs, new, self.words, self.encoding)


@dataclass(frozen=True)
class Haar(Digest):
    """Wavelet digest: values of a domain of 2^levels cells as {(level, index): coefficient}; level 0 holds the average."""

    coef: dict[tuple[int, int], float] = field(hash=False)
    levels: int = 0
    low: int = 0
    total: float = 0.0

    @staticmethod
    def of(freq: dict[int, float], keep: int | None = None) -> Haar:
        low, high = min(freq), max(freq)
        levels = max(1, (high - low).bit_length())
        d = Haar(Haar._coefficients({v - low: float(c) for v, c in freq.items()}, levels), levels, low, sum(freq.values()))
        return d if keep is None else d.kept(keep)

    @staticmethod
    def _coefficients(sums: dict[int, float], levels: int) -> dict[tuple[int, int], float]:
        coef: dict[tuple[int, int], float] = {}
        for level in range(levels, 0, -1):
            up: dict[int, float] = {}
            for i, s in sums.items():
                up[i >> 1] = up.get(i >> 1, 0.0) + s
                sign = 1 if i % 2 == 0 else -1
                coef[level, i >> 1] = coef.get((level, i >> 1), 0.0) + sign * s
            sums = up
        coef[0, 0] = sums.get(0, 0.0)
        return {k: v for k, v in coef.items() if v or k == (0, 0)}

    def kept(self, n: int) -> Haar:
        size = lambda k: (-abs(self.coef[k]) / 2 ** ((self.levels - k[0]) / 2), k)
        top = sorted((k for k in self.coef if k != (0, 0)), key=size)[: max(0, n - 1)]
        return Haar({k: self.coef[k] for k in [(0, 0), *top]}, self.levels, self.low, self.total)

    def cell(self, v: int) -> float:
        i = v - self.low
        if not 0 <= i < 1 << self.levels:
            return 0.0
        s = self.coef.get((0, 0), 0.0)
        for level in range(1, self.levels + 1):
            at = i >> (self.levels - level)
            s = (s + (1 if at % 2 == 0 else -1) * self.coef.get((level, at >> 1), 0.0)) / 2
        return s

    def selectivity(self, pred) -> float:
        low, high = pred.args
        a = self.low if low is None else max(self.low, low)
        b = self.low + (1 << self.levels) - 1 if high is None else min(self.low + (1 << self.levels) - 1, high)
        return min(1.0, max(0.0, self._prefix(b) - self._prefix(a - 1)) / self.total) if self.total and a <= b else 0.0

    def _prefix(self, v: int) -> float:
        i, out, s = v - self.low + 1, 0.0, self.coef.get((0, 0), 0.0)
        if i <= 0:
            return 0.0
        if i >= 1 << self.levels:
            return s
        for level in range(1, self.levels + 1):
            at = (i >> (self.levels - level)) & 1
            c = self.coef.get((level, i >> (self.levels - level + 1)), 0.0)
            left, right = (s + c) / 2, (s - c) / 2
            out, s = (out + left, right) if at else (out, left)
        return out

    def spread(self, low: int, levels: int) -> Haar:
        """The same values over a wider domain that starts at `low`. If that holds the old domain as one of its blocks, coefficients only move, and a block
        above each gets one more; else kept cells move to new coefficients, at most `levels` for each."""
        if (self.low, self.levels) == (low, levels):
            return self
        up, block = levels - self.levels, (self.low - low) >> self.levels
        if up >= 0 and block << self.levels == self.low - low and 0 <= block < 1 << up:
            coef = {(k + up, i + (block << (k - 1))): c for (k, i), c in self.coef.items() if k}
            s = coef[0, 0] = self.coef.get((0, 0), 0.0)
            for k in range(1, up + 1):
                at = block >> (up - k)
                coef[k, at >> 1] = s if at % 2 == 0 else -s
            return Haar(coef, levels, low, self.total)
        cells = {self.low + i: c for i in range(1 << self.levels) if (c := self.cell(self.low + i))} if self.levels <= 16 else self._steps()
        out = Haar._coefficients({v - low: c for v, c in cells.items()}, levels)
        size = lambda k: (-abs(out[k]) / 2 ** ((levels - k[0]) / 2), k)
        top = sorted((k for k in out if k != (0, 0)), key=size)[: max(0, len(self.coef) - 1 + abs(levels - self.levels))]
        return Haar({k: out[k] for k in [(0, 0), *top] if k in out}, levels, low, self.total)

    def _steps(self) -> dict[int, float]:
        """Cells between the edges of kept coefficients, each block's mass at its middle, for domains too wide to list."""
        edges = {0, 1 << self.levels}
        for level, i in self.coef:
            if level:
                width = 1 << (self.levels - level)
                edges |= {2 * i * width, (2 * i + 1) * width, (2 * i + 2) * width}
        edges = sorted(edges)
        return {self.low + (a + b) // 2: m for a, b in zip(edges, edges[1:], strict=False) if (m := self._prefix(self.low + b - 1) - self._prefix(self.low + a - 1))}

    def fuse(self, n, other, m):
        if isinstance(other, Empty):
            return self
        low, high = min(self.low, other.low), max(self.low + (1 << self.levels), other.low + (1 << other.levels)) - 1
        if all(d.low % (1 << d.levels) == 0 for d in (self, other)) and low ^ high >= 0:  # blocks of one dyadic grid
            levels = max(1, (low ^ high).bit_length())
            low = low >> levels << levels
        else:
            levels = max(1, (high - low).bit_length())
        if (self.low, self.levels) != (other.low, other.levels):
            return self.spread(low, levels).fuse(n, other.spread(low, levels), m)
        return Haar({k: self.coef.get(k, 0.0) + other.coef.get(k, 0.0) for k in {*self.coef, *other.coef}}, self.levels, self.low, self.total + other.total)

    def nbytes(self):
        return BUCKET * len(self.coef)

    def coarsenings(self, b=1):
        d = self
        while len(d.coef) > 1:
            after = d.kept(max(1, len(d.coef) - b))
            xx, xy, yy = d.products(after)
            yield max(0.0, xx - 2 * xy + yy), d.nbytes() - after.nbytes(), lambda after=after: after
            d = after

    @cached_property
    def _line(self) -> tuple[np.ndarray, np.ndarray]:
        """Points and mass of the values before them: linear between the edges of the coefficients' cells, where the slope changes."""
        own = [(k, i, c) for (k, i), c in self.coef.items() if k]
        width = np.array([1 << (self.levels - k + 1) for k, _, _ in own], np.int64)
        start, slope = width * np.array([i for _, i, _ in own], np.int64), np.array([c for _, _, c in own], float) / width
        ends, even = np.array([0, 1 << self.levels]), self.coef.get((0, 0), 0.0) / (1 << self.levels)
        cuts, at = np.unique(np.concatenate([ends, start, start + width // 2, start + width]), return_inverse=True)
        slopes = np.cumsum(np.bincount(at, np.concatenate([[even, -even], slope, -2 * slope, slope]), len(cuts)))[:-1]
        return cuts + float(self.low), np.concatenate([[0.0], np.cumsum(slopes * np.diff(cuts))])

    def products(self, other):
        """Prefix ranges, as for histograms: cumulative mass is linear between the edges of either."""
        a, b = self._line, other._line
        cuts = np.unique(np.concatenate([a[0], b[0]]))
        return _line_products(cuts, np.interp(cuts, *a) / (self.total or 1.0), np.interp(cuts, *b) / (other.total or 1.0))


@dataclass(frozen=True)
class Sample(Digest):
    """The `size` values of least hash, sorted as (hash, value); `total` values stand behind them."""

    rows: tuple[tuple[int, int], ...]
    total: float
    size: int

    @cached_property
    def values(self) -> list[int]:
        return sorted(v for _, v in self.rows)

    def selectivity(self, pred) -> float:
        low, high = pred.args
        a = 0 if low is None else bisect.bisect_left(self.values, low)
        b = len(self.values) if high is None else bisect.bisect_right(self.values, high)
        return max(0, b - a) / len(self.values) if self.values else 0.0

    def fuse(self, n, other, m):
        if isinstance(other, Empty):
            return self
        return Sample(tuple(sorted({*self.rows, *other.rows})[: max(self.size, other.size)]), self.total + other.total, max(self.size, other.size))

    def nbytes(self):
        return BUCKET * len(self.rows)

    def coarsenings(self, b=1):
        d = self
        while len(d.rows) > b:
            after = Sample(d.rows[: len(d.rows) - b], self.total, len(d.rows) - b)
            xx, xy, yy = d.products(after)
            yield max(0.0, xx - 2 * xy + yy), BUCKET * b, lambda after=after: after
            d = after

    def products(self, other):
        cuts = sorted({*self.values, *other.values})
        share = lambda d, v: bisect.bisect_right(d.values, v) / (len(d.values) or 1)
        xx = xy = yy = 0.0
        for v, w in zip(cuts, [*cuts[1:], cuts[-1] + 1] if cuts else [], strict=True):
            x, y = share(self, v), share(other, v)
            xx, xy, yy = xx + (w - v) * x * x, xy + (w - v) * x * y, yy + (w - v) * y * y
        return xx, xy, yy
