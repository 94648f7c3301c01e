"""A cache of compressed block pairs: the same gate on the same bytes gives the same bytes."""

from __future__ import annotations

from collections import OrderedDict


class LruBlockCache:
    """The lines used least recently go first; after probation lookups without any hit it turns itself off."""

    def __init__(self, lines: int = 64, probation: int = 256):
        self.lines, self.probation = lines, probation
        self.kept: OrderedDict[tuple, tuple] = OrderedDict()
        self.lookups = self.hits = 0

    @property
    def on(self) -> bool:
        return self.lines > 0 and not (self.lookups >= self.probation and not self.hits)

    def get(self, key: tuple) -> tuple | None:
        if not self.on:
            return None
        self.lookups += 1
        found = self.kept.get(key)
        if found is not None:
            self.hits += 1
            self.kept.move_to_end(key)
        return found

    def put(self, key: tuple, value: tuple) -> None:
        if self.on:
            self.kept[key] = value
            self.kept.move_to_end(key)
            while len(self.kept) > self.lines:
                self.kept.popitem(last=False)
