"""Growth of heavy sets in one task, from the records of one owner."""

from __future__ import annotations

from collections.abc import Container, Iterable, Iterator, Mapping, Sequence
from dataclasses import dataclass

from ..model import Limits
from .trie import TailTrie


#: Item, parent, count and place of a node, eight bytes each: what a compact tree would need.
NODE_BYTES = 32


@dataclass(frozen=True)
class Switches:
    """How the search is cut.

    prune_suffix: a set that is not heavy gets no base. stop_on_weight: the walk over an item list ends at the first
    mean below the weight threshold; ``single`` tests the item's own weight, as printed, and loses sets. bound, where
    prune_suffix is off: ``mean`` follows a set while its support times its mean weight reaches the threshold,
    ``support`` while its support does, so every set that is tested and frequent gets its base, ``lowest`` takes its
    lightest weight, as printed, and loses sets. keep_mean: items of a base are dropped by the
    mean bound as well as by support. every: counts on every node of the tree.
    """

    prune_suffix: bool = True
    stop_on_weight: bool | str = True
    bound: str = "mean"
    keep_mean: bool = True
    every: bool = False


CUTOFF = Switches()
CEILING = Switches(prune_suffix=False, stop_on_weight=False, keep_mean=False, every=True)


@dataclass
class Counters:
    search: int = 0
    tree: int = 0
    live: int = 0
    peak: int = 0

    def made(self, nodes: int) -> None:
        self.tree += nodes
        self.live += nodes
        self.peak = max(self.peak, self.live)


def walk(records: Iterable[tuple[Sequence[int], int]], weights: Mapping[int, int], limits: Limits, starts: set[int], switches: Switches = CUTOFF, counters: Counters | None = None, fold: bool = True, only: Container[tuple[int, ...]] | None = None) -> Iterator[tuple[tuple[int, ...], int, int]]:
    """(ranks from heavy to light, support, summed weight) of the heavy sets whose heaviest item is in ``starts``.

    Sets are taken from a stack, heaviest item first; all that is added later is no heavier. Without ``fold`` a
    record counts for the suffix at its end alone, as it has to where each suffix got records of its own. ``only``: a set
    that is not in it is not extended when its turn comes, though its base waits on the stack until then.
    """
    count = counters or Counters()
    root = TailTrie(switches.every)
    for path, n in records:
        root.insert(path, n)
    count.made(len(root))
    for first in sorted(root.heads, reverse=True):
        if first in starts:
            s, w = root.support(first), weights[first]
            count.search += 1
            if limits.heavy(s, w, 1):
                yield (first,), s, w
            if go_on(s, w, 1, w, limits, switches) and (only is None or (first,) in only):
                yield from _extend((first,), w, root.project(first), weights, limits, switches, count, only)
        if fold:
            root.fold(first)
    count.live -= len(root)


def go_on(s: int, sw: int, k: int, lightest: int, limits: Limits, switches: Switches) -> bool:
    if switches.prune_suffix:
        return limits.heavy(s, sw, k)
    if s < limits.min_sup:
        return False
    if switches.bound == "support":
        return True
    return limits.reach(s, lightest, 1) if switches.bound == "lowest" else limits.reach(s, sw, k)


def _extend(suffix: tuple[int, ...], sw: int, base: dict, weights: Mapping[int, int], limits: Limits, switches: Switches, count: Counters, only: Container[tuple[int, ...]] | None = None) -> Iterator[tuple]:
    stack = [(suffix, sw, base)]
    while stack:
        suffix, sw, base = stack.pop()
        if only is not None and suffix not in only:
            continue
        k = len(suffix)
        totals: dict[int, int] = {}
        for path, n in base.items():
            for item in path:
                totals[item] = totals.get(item, 0) + n
        kept = {i for i, s in totals.items() if s >= limits.min_sup and (not switches.keep_mean or limits.reach(s, sw, k))}
        trie = TailTrie(switches.every)
        for path, n in base.items():
            trie.insert([i for i in path if i in kept], n)
        count.made(len(trie))
        for item in sorted(totals if not switches.keep_mean else kept, reverse=True):
            more, s = sw + weights[item], totals[item]
            light = weights[item] < limits.min_wt if switches.stop_on_weight == "single" else limits.light(more, k + 1)
            if switches.stop_on_weight and light:
                break
            count.search += 1
            if limits.heavy(s, more, k + 1):
                yield (*suffix, item), s, more
            if item in kept:
                if go_on(s, more, k + 1, weights[item], limits, switches):
                    below = trie.project(item)
                    if below:
                        stack.append(((*suffix, item), more, below))
                trie.fold(item)
        count.live -= len(trie)
