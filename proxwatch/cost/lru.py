"""Page accesses of the R-tree baseline after resident levels and a small LRU buffer."""

from __future__ import annotations

from collections import OrderedDict
from collections.abc import Iterable


class Buffer:
    """An LRU buffer of pages; the top ``resident_levels`` levels of a tree of that height are in memory and cost nothing."""

    def __init__(self, pages: int = 20, resident_levels: int = 2, height: int = 0):
        self.pages, self.free_from = pages, height - resident_levels
        self.held: OrderedDict[tuple[int, int], None] = OrderedDict()
        self.accesses = self.hits = 0

    def read(self, trace: Iterable[tuple[int, int]]) -> None:
        """trace: (node, level) in order, level 0 the leaves."""
        for page in trace:
            if page[1] >= self.free_from:
                continue
            self.accesses += 1
            if page in self.held:
                self.hits += 1
                self.held.move_to_end(page)
            else:
                self.held[page] = None
                if len(self.held) > self.pages:
                    self.held.popitem(last=False)


def simulate(trace: Iterable[tuple[int, int]], pages: int = 20, resident_levels: int = 2, height: int = 0) -> dict[str, int]:
    """Accesses, hits and misses of one trace from an empty buffer."""
    b = Buffer(pages, resident_levels, height)
    b.read(trace)
    return {"accesses": b.accesses, "hits": b.hits, "misses": b.accesses - b.hits}
