"""Sequences held in a few bytes a position: numbers of five-token windows, and labels. A position's keys
follow from its window, so each window is named once and a sequence's keys are made when they are read."""

from __future__ import annotations

from array import array
from collections.abc import Callable, Iterator

import numpy as np

#: Stand for what lies before and after a sequence; no token equals them.
BEFORE, AFTER = 0, 1


class Sequences:
    """A list of (keys, gold) that makes its items on demand."""

    def __init__(self, windows: np.ndarray, place: np.ndarray, gold: np.ndarray, start: np.ndarray, end: np.ndarray):
        self.windows, self.place, self.gold, self.start, self.end = windows, place, gold, start, end

    def __len__(self) -> int:
        return len(self.start)

    def __getitem__(self, i: int) -> tuple[np.ndarray, np.ndarray]:
        at = slice(self.start[i], self.end[i])
        return self.windows[self.place[at]], self.gold[at].astype(np.int64)

    def __iter__(self) -> Iterator[tuple[np.ndarray, np.ndarray]]:
        return (self[i] for i in range(len(self)))


class Pack:
    """Gathers sequences in order. keys_of: tokens -> keys of each position, which must depend on two
    tokens on either side at most; number: a key's own number, if it has one for all data."""

    def __init__(self, keys_of: Callable[[list], list[list[str]]], number: Callable[[str], int] | None = None):
        self.keys_of, self.number = keys_of, number
        self.names: dict[str, int] = {}
        self.known: dict[tuple, int] = {}
        self.rows: list[list[int]] = []
        self.place, self.gold, self.size, self.mark = array("i"), array("b"), array("i"), array("b")

    def _row(self, window: tuple) -> list[int]:
        mini = [t for t in window if t is not BEFORE and t is not AFTER]
        keys = self.keys_of(mini)[sum(t is not BEFORE for t in window[:2])]
        return [self.number(k) if self.number else self.names.setdefault(k, len(self.names)) for k in keys]

    def add(self, tokens: list, gold, mark: int) -> None:
        t = [BEFORE, BEFORE, *tokens, AFTER, AFTER]
        known, place = self.known, self.place
        for w in zip(t, t[1:], t[2:], t[3:], t[4:], strict=False):
            i = known.get(w)
            if i is None:
                known[w] = i = len(known)
                self.rows.append(self._row(w))
            place.append(i)
        self.gold.extend(gold)
        self.size.append(len(tokens))
        self.mark.append(mark)

    def done(self) -> None:
        """No more sequences follow: lets the windows' names go."""
        self.known = {}
        width = len(self.rows[0]) if self.rows else 1
        self.windows = np.array(self.rows, dtype=np.int32).reshape(-1, width)
        self.rows = []
        self.place_, self.gold_ = np.frombuffer(self.place, dtype=np.int32), np.frombuffer(self.gold, dtype=np.int8)
        size = np.frombuffer(self.size, dtype=np.int32).astype(np.int64)
        self.end = np.cumsum(size)
        self.start = self.end - size
        self.marks = np.frombuffer(self.mark, dtype=np.int8)

    def split(self, train: np.ndarray, test: np.ndarray) -> tuple[Sequences, Sequences, int]:
        """Sequences of both masks and the number of keys. Keys are numbered as they first occur in
        training, as training.encode numbers them; others are -1."""
        if self.number or not train.any():
            windows, n = (self.windows, 0) if self.number else (np.full_like(self.windows, -1), 0)
        else:
            first = np.full(len(self.windows), len(self.place_), dtype=np.int64)
            on = np.repeat(train, self.end - self.start)
            at = np.flatnonzero(on)
            first[self.place_[at][::-1]] = at[::-1]  # the earliest is written last
            used = np.argsort(first, kind="stable")[: int((first < len(self.place_)).sum())]
            key, where = np.unique(self.windows[used].ravel(), return_index=True)
            number = np.full(len(self.names), -1, dtype=np.int32)
            number[key[np.argsort(where)]] = np.arange(len(key), dtype=np.int32)
            windows, n = number[self.windows], len(key)
        some = lambda m: Sequences(windows, self.place_, self.gold_, self.start[m], self.end[m])
        return some(train), some(test), n
