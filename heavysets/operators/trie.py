"""A prefix tree in flat lists that keeps counts at the tails of what was inserted."""

from __future__ import annotations

from collections.abc import Iterable


class TailTrie:
    """Paths of rising ranks. A node's count covers only paths that end there, until heavier items are folded.

    With ``every`` each node of a path counts, as in the ordinary tree of the baseline.
    """

    __slots__ = ("at", "counts", "every", "heads", "items", "parents")

    def __init__(self, every: bool = False):
        self.every = every
        self.items, self.parents, self.counts = [-1], [-1], [0]
        self.at: dict[tuple[int, int], int] = {}
        self.heads: dict[int, list[int]] = {}

    def __len__(self) -> int:
        return len(self.items) - 1

    def insert(self, path: Iterable[int], n: int) -> None:
        node = 0
        for item in path:
            key = (node, item)
            node = self.at.get(key, -1)
            if node < 0:
                node = self.at[key] = len(self.items)
                self.items.append(item)
                self.parents.append(key[0])
                self.counts.append(0)
                self.heads.setdefault(item, []).append(node)
            if self.every:
                self.counts[node] += n
        if not self.every and node:
            self.counts[node] += n

    def support(self, item: int) -> int:
        return sum(self.counts[x] for x in self.heads.get(item, ()))

    def project(self, item: int) -> dict[tuple[int, ...], int]:
        """Prefix paths of the item's nodes with their counts; paths that are equal are one."""
        out: dict[tuple[int, ...], int] = {}
        for node in self.heads.get(item, ()):
            n = self.counts[node]
            if not n:
                continue
            path, up = [], self.parents[node]
            while up:
                path.append(self.items[up])
                up = self.parents[up]
            if path:
                key = tuple(reversed(path))
                out[key] = out.get(key, 0) + n
        return out

    def fold(self, item: int) -> None:
        """The item is done: its counts move to the parents."""
        if self.every:
            return
        for node in self.heads.get(item, ()):
            up = self.parents[node]
            if up:
                self.counts[up] += self.counts[node]
            self.counts[node] = 0
