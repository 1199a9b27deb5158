"""A bounded memory of values by string, for workers that meet the same words again and again."""

from __future__ import annotations

from collections.abc import Callable, Iterable


class Remembered:
    """Two generations of a dictionary: when the young one is full it becomes the old one, and what is met again moves back."""

    def __init__(self, entries: int):
        self.entries, self.young, self.old = entries, {}, {}

    def learn(self, keys: Iterable[str], make: Callable[[list[str]], list]) -> None:
        """Have every key in ``young``; ``make`` gives the values of keys not met before."""
        keys = keys if isinstance(keys, (set, frozenset)) else set(keys)
        missing = keys.difference(self.young)
        if not missing:
            return
        if len(self.young) + len(missing) > self.entries:
            self.old, self.young = self.young, {}
            missing = keys
        old = self.old
        new = [k for k in missing if k not in old]
        self.young.update((k, old[k]) for k in missing if k in old)
        if new:
            self.young.update(zip(new, make(new)))

    def look_up(self, keys: list[str], make: Callable[[list[str]], list]) -> list:
        self.learn(set(keys), make)
        return list(map(self.young.__getitem__, keys))


class Computed(dict):
    """A dictionary that computes what it lacks.

    ``trim`` between pieces of work makes it the old generation once it holds half the entries; what is met again moves back.
    """

    def __init__(self, make: Callable, entries: int):
        super().__init__()
        self.make, self.entries, self.old = make, entries, {}

    def __missing__(self, key):
        value = self.old.get(key)
        if value is None:
            value = self.make(key)
        self[key] = value
        return value

    def trim(self) -> None:
        if len(self) > self.entries // 2:
            self.old = dict(self)
            self.clear()
