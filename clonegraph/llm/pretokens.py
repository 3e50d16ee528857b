"""Bounded memory of what a tokenizer makes of pre-tokens."""

from __future__ import annotations

from collections.abc import Callable


class Recent(dict):
    """Results of ``make`` by key; when ``size`` are known they become the old generation, and what is asked again moves on."""

    def __init__(self, make: Callable, size: int = 5 << 15):
        super().__init__()
        self.make, self.size, self.old = make, size, {}

    def __missing__(self, key):
        got = self.old.get(key)
        if got is None:
            got = self.make(key)
        if len(self) >= self.size:
            self.old = dict(self)
            self.clear()
        self[key] = got
        return got
