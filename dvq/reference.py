"""Row-at-a-time builders in plain Python: oracles for tests and negative controls. Small inputs only."""

from __future__ import annotations

import random
from dataclasses import dataclass, field


@dataclass
class State:
    level: int = 0
    kept: dict = field(default_factory=dict)  # value -> rows
    seen: dict = field(default_factory=dict)  # value -> rows counted

    def size(self, cap, charge=True):
        return sum(len(r) + (charge and cap is not None and len(r) >= cap) for r in self.kept.values())


def scan_build(rows, value, level_of, budget: int, cap: int | None, rng: random.Random, charge: bool = True):
    """States after each row. The level rises until the size is under the budget; a victim is one of the old rows."""
    s = State()
    for row in rows:
        v = value(row)
        if level_of(v) >= s.level:
            kept = s.kept.setdefault(v, [])
            s.seen[v] = s.seen.get(v, 0) + 1
            if cap is None or len(kept) < cap:
                kept.append(row)
            elif rng.random() < cap / s.seen[v]:
                kept[rng.randrange(cap)] = row
        while s.size(cap, charge) >= budget:
            for w in [w for w in s.kept if level_of(w) == s.level]:
                del s.kept[w], s.seen[w]
            s.level += 1
        yield s


def coin_flip_build(rows, value, rate: float, rng: random.Random) -> set:
    """A coin for every row of a value not yet held: frequent values get in more easily."""
    held: set = set()
    for row in rows:
        if value(row) not in held and rng.random() < rate:
            held.add(value(row))
    return held


def first_come_build(rows, value, size: int) -> set:
    """New values until the space is full: late values never get in."""
    held: set = set()
    for row in rows:
        if len(held) < size:
            held.add(value(row))
    return held


class Pairing:
    """A capped value under deletions: a deletion is made good by a later insertion.

    n live rows, kept ones, and the deletions not yet made good: owed_in of kept
    rows, owed_out of others.
    """

    def __init__(self, cap: int, n: int, kept: list, owed_in: int, owed_out: int, rng: random.Random) -> None:
        self.cap, self.n, self.kept, self.owed_in, self.owed_out, self.rng = cap, n, list(kept), owed_in, owed_out, rng

    def delete(self, key) -> None:
        self.n -= 1
        if key in self.kept:
            self.kept.remove(key)
            self.owed_in += 1
        else:
            self.owed_out += 1
        self._settle()

    def insert(self, key) -> None:
        owed = self.owed_in + self.owed_out
        whole = len(self.kept) == self.n
        self.n += 1
        if owed:
            if self.rng.random() * owed < self.owed_in:
                self.kept.append(key)
                self.owed_in -= 1
            else:
                self.owed_out -= 1
        elif whole and len(self.kept) < self.cap:
            self.kept.append(key)
        elif self.rng.random() < self.cap / self.n:
            self.kept[self.rng.randrange(len(self.kept))] = key
        self._settle()

    def _settle(self) -> None:
        if len(self.kept) == self.n:
            self.owed_in = self.owed_out = 0
