"""Growth of heavy sets in one task over baskets as 64-bit masks: the sets and counts of ``grow.walk``, with arrays in place of trees.

A rank is a bit, the lightest the highest, so masks in order are paths in order: the nodes of a tree are the distinct
prefixes of its paths, which neighbours in that order tell. Cutting a path before an item keeps the order.
"""

from __future__ import annotations

from collections.abc import Iterable, Iterator, Mapping

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc

from ..model import Limits
from . import footprint
from .grow import CUTOFF, Counters, Switches, go_on

#: Ranks that a mask holds.
WIDTH = 64
#: Masks that are spread to bits at once.
SPREAD = 8192


def packed(shipments: Iterable[tuple[pa.Array, pa.Array]], ranks: list[int]) -> tuple[np.ndarray, np.ndarray]:
    """Masks and counts of records that come in arrays (lists of ranks, n); ``ranks`` are those of the places, rising."""
    bits, parts = np.zeros(max(ranks, default=0) + 1, dtype=np.uint64), [(np.zeros(0, np.uint64), np.zeros(0, np.int64))]
    bits[ranks] = [bit(place) for place in range(len(ranks))]
    for lists, n in shipments:
        lengths = pc.list_value_length(lists).to_numpy(zero_copy_only=False)
        starts = np.cumsum(lengths) - lengths  # no list is empty
        if len(starts):
            parts.append((np.bitwise_or.reduceat(bits[lists.flatten().to_numpy()], starts), n.to_numpy()))
    return tuple(np.concatenate(columns) for columns in zip(*parts, strict=True))


def merged(masks: np.ndarray, n: np.ndarray, in_order: bool = False) -> tuple[np.ndarray, np.ndarray]:
    """Equal masks as one, in order."""
    if not len(masks):
        return masks, n
    if not in_order:
        order = np.argsort(masks)
        masks, n = masks[order], n[order]
    first = np.flatnonzero(np.concatenate(([True], masks[1:] != masks[:-1])))
    return (masks, n) if len(first) == len(masks) else (masks[first], np.add.reduceat(n, first))


def tree_nodes(masks: np.ndarray) -> int:
    """Distinct prefixes of the paths of merged masks: each adds what it does not share with the one before."""
    if not len(masks):
        return 0
    low = masks[1:] ^ masks[:-1]  # its highest bit is where the two part; smeared to all below
    for step in (1, 2, 4, 8, 16, 32):
        low = low | (low >> np.uint64(step))
    return int(np.bitwise_count(masks[0])) + int(np.bitwise_count(masks[1:] & low).sum())


def totals(masks: np.ndarray, n: np.ndarray) -> np.ndarray:
    """Support by place of the bit, the highest first."""
    out = np.zeros(WIDTH, dtype=np.int64)
    for at in range(0, len(masks), SPREAD):
        spread = np.unpackbits(masks[at : at + SPREAD].astype(">u8").view(np.uint8).reshape(-1, 8), axis=1)
        out += np.rint(n[at : at + SPREAD].astype(np.float64) @ spread.astype(np.float64)).astype(np.int64)
    return out


def bit(place: int) -> int:
    return 1 << (WIDTH - 1 - place)


def below(masks: np.ndarray, n: np.ndarray, place: int) -> tuple[np.ndarray, np.ndarray]:
    """What stands before an item in the paths that hold it, from merged masks."""
    held = np.flatnonzero(masks & np.uint64(bit(place)))
    cut = masks[held] & np.uint64((1 << WIDTH) - 2 * bit(place))
    full = np.searchsorted(cut, np.uint64(0), "right")  # nothing stands before it
    return merged(cut[full:], n[held][full:], True)


def walk(masks: np.ndarray, n: np.ndarray, ranks: list[int], weights: Mapping[int, int], limits: Limits, starts: set[int], switches: Switches = CUTOFF, counters: Counters | None = None, sizes: footprint.Sizes | None = None) -> Iterator[tuple[tuple[int, ...], int, int]]:
    """``grow.walk`` of records as masks; ``ranks`` are those of the places, rising, WIDTH at most. ``sizes`` is told of each step."""
    count = counters or Counters()
    masks, n = merged(masks, n)
    root, whole = tree_nodes(masks), totals(masks, n).tolist()
    count.made(root)
    for place in reversed(range(len(ranks))):
        if not whole[place] or ranks[place] not in starts:
            continue
        s, w = whole[place], weights[ranks[place]]
        count.search += 1
        if limits.heavy(s, w, 1):
            yield (ranks[place],), s, w
        if go_on(s, w, 1, w, limits, switches):
            yield from _extend((ranks[place],), w, below(masks, n, place), ranks, weights, limits, switches, count, sizes)
    count.live -= root


def _extend(suffix: tuple[int, ...], sw: int, base: tuple[np.ndarray, np.ndarray], ranks: list[int], weights: Mapping[int, int], limits: Limits, switches: Switches, count: Counters, sizes: footprint.Sizes | None = None) -> Iterator[tuple]:
    stack = [(suffix, sw, *base)]
    if sizes:
        sizes.waits(base[0], int(base[1].sum()))
    while stack:
        suffix, sw, masks, n = stack.pop()
        if sizes:
            sizes.taken()
        k = len(suffix)
        known = {place: s for place, s in enumerate(totals(masks, n).tolist()) if s}
        kept = {p for p, s in known.items() if s >= limits.min_sup and (not switches.keep_mean or limits.reach(s, sw, k))}
        if len(kept) < len(known):
            masks, n = merged(masks & np.uint64(sum(map(bit, kept))), n)
            empty = np.searchsorted(masks, np.uint64(0), "right")
            masks, n = masks[empty:], n[empty:]
        nodes = tree_nodes(masks)
        count.made(nodes)
        for place in sorted(known if not switches.keep_mean else kept, reverse=True):
            item, s = ranks[place], known[place]
            more = sw + weights[item]
            light = weights[item] < limits.min_wt if switches.stop_on_weight == "single" else limits.light(more, k + 1)
            if switches.stop_on_weight and light:
                break
            count.search += 1
            if limits.heavy(s, more, k + 1):
                yield (*suffix, item), s, more
            if place in kept and go_on(s, more, k + 1, weights[item], limits, switches):
                paths = below(masks, n, place)
                if len(paths[0]):
                    stack.append(((*suffix, item), more, *paths))
                    if sizes:
                        sizes.waits(paths[0], s)
        if sizes:
            sizes.step(suffix, nodes, sum(known.values()))
        count.live -= nodes
