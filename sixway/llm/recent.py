"""A bounded memory in two generations, which keeps what is asked for again."""

from __future__ import annotations


class Recent:
    """At most ``2 * limit`` entries: when the young generation is full it becomes the old one."""

    def __init__(self, limit: int):
        self.limit = limit
        self.young: dict[str, bytes] = {}
        self.old: dict[str, bytes] = {}

    def seldom(self, key: str) -> bytes | None:
        """Second look, for keys that aren't in the young generation."""
        got = self.old.get(key)
        if got is not None:
            self.put(key, got)
        return got

    def put(self, key: str, value: bytes) -> None:
        self.young[key] = value

    def settle(self) -> None:
        """Make room; called between texts, so ``young`` stays one dict within a text."""
        if len(self.young) >= self.limit:
            self.young, self.old = {}, self.young
