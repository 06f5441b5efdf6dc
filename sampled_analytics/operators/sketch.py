"""A lossy counter of key hashes: it may forget rare keys, and never counts one too high."""

from __future__ import annotations

import math

import numpy as np


class LossyCounter:
    """Counts of the frequent among a stream of 64-bit keys, in about log(error * rows) / error entries.

    The stream is seen in buckets of 1/error rows.  At the end of each, keys whose count and possible undercount do not exceed the number of
    buckets are forgotten.  A key that is counted at all has a count of at most what was seen of it; one with more than
    error * rows occurrences is never forgotten.
    """

    def __init__(self, error: float = 1e-4):
        if not 0 < error < 1:
            raise ValueError("error must lie between 0 and 1")
        self.width = math.ceil(1 / error)
        self.seen = 0
        # Sorted keys, the count of each, and what may have been missed of it before it was met.
        self.keys, self.counts, self.missed = (np.zeros(0, dtype=np.int64) for _ in range(3))
        self.most_entries = 0

    def ranks(self, keys: np.ndarray) -> np.ndarray:
        """For each row the count of its key after it, in order of arrival; updates the counts once per distinct key."""
        out = np.empty(len(keys), dtype=np.int64)
        at = 0
        while at < len(keys):  # a batch is cut where a bucket ends
            end = min(len(keys), at + self.width - self.seen % self.width)
            out[at:end] = self._count(keys[at:end])
            self.seen += end - at
            if self.seen % self.width == 0:
                self._forget()
            at = end
        return out

    def _count(self, keys: np.ndarray) -> np.ndarray:
        order = np.argsort(keys, kind="stable")
        ordered = keys[order]
        first = np.flatnonzero(np.concatenate([[True], ordered[1:] != ordered[:-1]]))
        many = np.diff(np.append(first, len(keys)))
        distinct = ordered[first]
        place = np.searchsorted(self.keys, distinct)
        known = np.zeros(len(distinct), dtype=bool)
        inside = place < len(self.keys)
        known[inside] = self.keys[place[inside]] == distinct[inside]
        before = np.zeros(len(distinct), dtype=np.int64)
        before[known] = self.counts[place[known]]
        self.counts[place[known]] += many[known]
        new = ~known
        self.keys = np.insert(self.keys, place[new], distinct[new])
        self.counts = np.insert(self.counts, place[new], many[new])
        self.missed = np.insert(self.missed, place[new], self.seen // self.width)
        self.most_entries = max(self.most_entries, len(self.keys))
        out = np.empty(len(keys), dtype=np.int64)
        out[order] = np.repeat(before, many) + np.arange(len(keys)) - np.repeat(first, many) + 1
        return out

    def _forget(self) -> None:
        stay = self.counts + self.missed > self.seen // self.width
        self.keys, self.counts, self.missed = self.keys[stay], self.counts[stay], self.missed[stay]

    def bytes(self) -> int:
        """Largest size so far: three 64-bit numbers an entry."""
        return self.most_entries * 24


class ExactCounter(LossyCounter):
    """The same interface with a plain table of every key: its memory follows the number of groups."""

    def _forget(self) -> None:
        pass
