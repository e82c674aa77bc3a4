"""Term ids, and sets of them as runs of consecutive ids."""

from __future__ import annotations

from dataclasses import dataclass, field
from functools import cached_property

import numpy as np

PAGE = 4096  # ids of a page of a bitmap


class Vocabulary:
    """Ids of terms. Without a frame all are held; else what is not held is looked up in a frame (term, tid) and kept."""

    def __init__(self, ids: dict[str, int], frame=None):
        self.ids, self.frame = ids, frame
        self.whole = frame is None
        self.unknown: set[str] = set()

    def __getstate__(self):
        return {"ids": self.ids, "frame": None, "whole": self.whole, "unknown": self.unknown}

    def resolve(self, terms) -> None:
        """Looks up what is not known yet, in one job."""
        new = {t for t in terms if t not in self.ids and t not in self.unknown}
        if new and not self.whole:
            from pyspark.sql import functions as F

            if self.frame is None:
                raise LookupError("a vocabulary that left its session knows the terms looked up before only; see hold()")
            self.ids.update((r.term, r.tid) for r in self.frame.where(F.col("term").isin(sorted(new))).collect())
        self.unknown |= new - set(self.ids)

    def id(self, term: str) -> int | None:
        if term not in self.ids and term not in self.unknown:
            self.resolve([term])
        return self.ids.get(term)

    def named(self, tids) -> dict[int, str]:
        """The terms of ids; those not held are looked up in one job and kept."""
        wanted = set(tids)
        out = {i: t for t, i in self.ids.items() if i in wanted}
        if new := wanted - set(out):
            from pyspark.sql import functions as F

            found = {r.tid: r.term for r in self.frame.where(F.col("tid").isin(sorted(new))).collect()}
            self.ids.update((t, i) for i, t in found.items())
            out |= found
        return out

    def hold(self) -> None:
        """Takes in all terms, for use where the frame cannot be read and the terms asked for are not known beforehand."""
        if not self.whole:
            self.ids.update((r.term, r.tid) for r in self.frame.select("term", "tid").toLocalIterator())
            self.whole = True


@dataclass(frozen=True)
class Runs:
    """A set of ids as runs [start, end) in order, with gaps between them."""

    starts: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    ends: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))

    @staticmethod
    def of(ids) -> Runs:
        x = np.unique(np.fromiter(ids, np.int64))
        return Runs._united(x, x + 1)

    @staticmethod
    def _united(starts: np.ndarray, ends: np.ndarray) -> Runs:
        if not len(starts):
            return Runs()
        order = np.argsort(starts, kind="stable")
        starts, reach = starts[order], np.maximum.accumulate(ends[order])
        new = np.flatnonzero(np.concatenate([[True], starts[1:] > reach[:-1]]))
        return Runs(starts[new], reach[np.concatenate([new[1:] - 1, [len(starts) - 1]])])

    def __len__(self) -> int:
        return len(self.starts)

    def __or__(self, other: Runs) -> Runs:
        return Runs._united(np.concatenate([self.starts, other.starts]), np.concatenate([self.ends, other.ends]))

    @cached_property
    def _before(self) -> np.ndarray:
        return np.concatenate([[0], np.cumsum(self.ends - self.starts)])

    @property
    def total(self) -> int:
        return int(self._before[-1])

    def below(self, x: np.ndarray) -> np.ndarray:
        """How many ids are below each x."""
        if not len(self.starts):
            return np.zeros(len(x), np.int64)
        i = np.searchsorted(self.starts, x, side="right") - 1
        at = np.maximum(i, 0)
        return np.where(i < 0, 0, self._before[at] + np.minimum(x, self.ends[at]) - self.starts[at])

    def holds(self, x: np.ndarray) -> np.ndarray:
        x = np.asarray(x, np.int64)
        if not len(self.starts):
            return np.zeros(len(x), bool)
        i = np.searchsorted(self.starts, x, side="right") - 1
        return (i >= 0) & (x < self.ends[np.maximum(i, 0)])

    def common(self, other: Runs) -> int:
        """How many ids both hold."""
        return int((other.below(self.ends) - other.below(self.starts)).sum())

    def ids(self) -> np.ndarray:
        return np.arange(self.total) + np.repeat(self.starts - self._before[:-1], self.ends - self.starts)

    def bitmap_bytes(self) -> int:
        """Size as pages of bits, empty pages left out."""
        first, last = self.starts // PAGE, (self.ends - 1) // PAGE
        return PAGE // 8 * int((last - first + 1).sum() - (first[1:] == last[:-1]).sum()) if len(self.starts) else 0
