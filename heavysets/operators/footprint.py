"""Where tree growth holds most bytes: a search over masks tells the sizes of all trees and bases, growth under tracing then builds those that may be the peak.

Tracing makes growth several times slower, and of a search's many thousand steps only a few can be its peak. The bytes of a step
lie between two bounds that follow from CPython's objects: lists and dicts by their lengths, tuples by their items, integers above
256 by their number. A step whose upper bound is below another's lower bound is not the peak.
"""

from __future__ import annotations

import gc
import tracemalloc
from collections.abc import Iterable, Mapping, Sequence

import numpy as np

from ..model import Limits
from . import grow

#: Bytes of an integer above SMALL, which others share, and of a tuple besides eight for each item.
INT, SMALL, TUPLE = 28, 256, 40
#: What may come on top in a step: lists and dicts by item; and with each base that waits: its place on the stack.
SLACK, WAITING = 40_000, 400


def dict_bytes(n: int) -> int:
    """Of a dict after ``n`` insertions: a table of a power of two, two thirds of it entries of 24 bytes, indices beside them."""
    slots = 8
    while slots * 2 // 3 < n:
        slots *= 2
    return 96 + slots * (1 if slots < 1 << 8 else 2 if slots < 1 << 16 else 4) + 24 * (slots * 2 // 3)


class Sizes:
    """Bounds of the bytes of each step, besides the root; ``baskets``: how many the root counts."""

    def __init__(self, baskets: int):
        self.most = 0
        self.open: list[tuple[int, int, int]] = []
        #: Of all that wait: bytes at least, and what may come on top; of the base that is extended: the same, and its dict's.
        self.held = self.spare = 0
        self.base = (0, 0, 0)
        self.steps: list[tuple[int, tuple[int, ...]]] = []
        self.slack = SLACK + INT * baskets // (SMALL + 1)  # counts that become large as the root is folded

    def waits(self, masks: np.ndarray, support: int) -> None:
        """A base of paths that count ``support`` together is put on the stack."""
        paths, table = len(masks), dict_bytes(len(masks))
        held = TUPLE * paths + 8 * int(np.bitwise_count(masks).sum()) + table
        spare = INT * min(paths, support // (SMALL + 1)) + WAITING
        self.open.append((held, spare, table))
        self.held += held
        self.spare += spare

    def taken(self) -> None:
        """The last base leaves the stack and is extended."""
        self.base = self.open.pop()
        self.held -= self.base[0]
        self.spare -= self.base[1]

    def step(self, suffix: tuple[int, ...], nodes: int, supports: int) -> None:
        """A set was extended: its tree, its base and all that waits are there at once."""
        table = dict_bytes(nodes)
        least = nodes * (4 * 8 + TUPLE + 2 * 8) + INT * max(0, nodes - SMALL) + table + self.base[0] + self.held
        large = INT * min(nodes, supports // (SMALL + 1)) + self.base[1] + self.spare
        # Lists have up to an eighth to spare; a dict that grows stands beside what it was.
        most = least + nodes * 4 + large + max([table, *(x[2] for x in self.open)]) // 2 + self.slack
        self.most = max(self.most, least)
        if most >= self.most:
            self.steps.append((most, suffix))

    def peaks(self) -> set[tuple[int, ...]]:
        """Sets whose extension may be the peak, and those on the way to them."""
        return {suffix[:k] for most, suffix in self.steps if most >= self.most for k in range(1, len(suffix) + 1)}


def traced_peak(records: Iterable[tuple[Sequence[int], int]], weights: Mapping[int, int], limits: Limits, starts: set[int], switches: grow.Switches, only: set[tuple[int, ...]] | None = None) -> int:
    """Bytes that ``grow.walk`` holds at its peak, as the interpreter traces them; trees of sets outside ``only`` are not built."""
    gc.collect()  # empties the free lists, whose objects would not be traced
    tracemalloc.start()
    try:
        for _ in grow.walk(records, weights, limits, starts, switches, only=only):
            pass
        return tracemalloc.get_traced_memory()[1]
    finally:
        tracemalloc.stop()
