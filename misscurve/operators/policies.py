"""Caches that are run access by access: each has use(block), true for a hit, and holds at most c blocks."""

from __future__ import annotations

from collections import OrderedDict


class Lru:
    refresh = True

    def __init__(self, c: int) -> None:
        self.c, self.held = c, OrderedDict()

    def use(self, block: int) -> bool:
        if block in self.held:
            if self.refresh:
                self.held.move_to_end(block)
            return True
        if self.c:
            self.held[block] = None
            if len(self.held) > self.c:
                self.held.popitem(last=False)
        return False


class Fifo(Lru):
    refresh = False


class Adaptive:
    """Adaptive replacement: blocks used once and blocks used again are two lists, and the ids that each list lost lately move the
    room between them."""

    def __init__(self, c: int) -> None:
        self.c, self.room = c, 0.0
        self.once, self.again, self.lost_once, self.lost_again = (OrderedDict() for _ in range(4))

    def _evict(self, keep_once: bool) -> None:
        over = len(self.once) > self.room or (not keep_once and len(self.once) == self.room)
        source, lost = (self.once, self.lost_once) if self.once and over else (self.again, self.lost_again)
        lost[source.popitem(last=False)[0]] = None

    def use(self, block: int) -> bool:
        if not self.c:
            return False
        for held in (self.once, self.again):
            if block in held:
                del held[block]
                self.again[block] = None
                return True
        a, b = len(self.lost_once), len(self.lost_again)
        if block in self.lost_once:
            self.room = min(self.c, self.room + max(1, b / a))
            self._evict(True)
            del self.lost_once[block]
            self.again[block] = None
        elif block in self.lost_again:
            self.room = max(0, self.room - max(1, a / b))
            self._evict(False)
            del self.lost_again[block]
            self.again[block] = None
        else:
            held = len(self.once) + len(self.again)
            if len(self.once) == self.c:  # no ids of that list are remembered then
                self.once.popitem(last=False)
            elif held >= self.c:
                if len(self.once) + a == self.c:
                    self.lost_once.popitem(last=False)
                elif held + a + b == 2 * self.c:
                    self.lost_again.popitem(last=False)
                self._evict(True)
            self.once[block] = None
        return False


POLICIES = {"lru": Lru, "fifo": Fifo, "adaptive": Adaptive}
