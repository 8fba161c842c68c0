"""Suffix tree of one sequence, built from left to right in linear time, with a trace of its construction."""

from __future__ import annotations

from dataclasses import dataclass, field

#: The end mark: no symbol of a sequence is negative.
END = -1


@dataclass
class Tree:
    """Nodes 0 (root), 1, ...; the edge into a node is symbols[begin : stop], an open leaf edge has stop None."""

    symbols: list[int]
    begin: list[int] = field(default_factory=lambda: [0])
    stop: list[int | None] = field(default_factory=lambda: [0])
    parent: list[int] = field(default_factory=lambda: [-1])
    link: list[int] = field(default_factory=lambda: [0])
    children: list[dict[int, int]] = field(default_factory=lambda: [{}])
    leaf_of: list[int] = field(default_factory=list)
    trace: list[tuple[int, int, int]] = field(default_factory=list)

    def new(self, begin: int, stop: int | None, parent: int) -> int:
        self.begin.append(begin)
        self.stop.append(stop)
        self.parent.append(parent)
        self.link.append(0)
        self.children.append({})
        self.children[parent][self.symbols[begin]] = len(self.begin) - 1
        return len(self.begin) - 1

    def edge_length(self, node: int, now: int) -> int:
        stop = self.stop[node]
        return (now if stop is None else stop) - self.begin[node]

    def depth(self, node: int) -> int:
        total, n = 0, len(self.symbols)
        while node > 0:
            total += self.edge_length(node, n)
            node = self.parent[node]
        return total

    def match_lengths(self) -> list[int]:
        """Depth of each leaf's parent, by start of the leaf: the longest match of the suffix."""
        depth = [-1] * len(self.begin)
        depth[0] = 0
        out = []
        for leaf in self.leaf_of[:-1]:
            node, way = self.parent[leaf], []
            while depth[node] < 0:
                way.append(node)
                node = self.parent[node]
            for v in reversed(way):
                depth[v] = depth[self.parent[v]] + self.edge_length(v, len(self.symbols))
            out.append(depth[self.parent[leaf]])
        return out

    def occurrences(self, pattern: list[int]) -> list[int]:
        """Starts (from 1) of a pattern: the leaves below where it ends."""
        node, at = 0, 0
        while at < len(pattern):
            child = self.children[node].get(pattern[at])
            if child is None:
                return []
            size = min(self.edge_length(child, len(self.symbols)), len(pattern) - at)
            if self.symbols[self.begin[child] : self.begin[child] + size] != pattern[at : at + size]:
                return []
            node, at = child, at + size
        below, found = [node], set()
        while below:
            v = below.pop()
            if not self.children[v] and v:
                found.add(v)
            below += self.children[v].values()
        return [i + 1 for i, leaf in enumerate(self.leaf_of[:-1]) if leaf in found]


def build(sequence, traced: bool = False) -> Tree:
    """Each phase appends one symbol. Open leaf edges grow by themselves; a phase ends early at the first suffix that is there already.

    The trace lists (phase, start, case): 2 for a new leaf, 3 where the phase ended; growing leaves aren't listed.
    """
    tree = Tree([*map(int, sequence), END])
    s = tree.symbols
    node, edge, size, waiting = 0, 0, 0, 0  # the active point, and how many suffixes are not yet explicit
    for i, symbol in enumerate(s):
        waiting += 1
        unlinked = 0
        while waiting:
            if not size:
                edge = i
            child = tree.children[node].get(s[edge])
            if child is None:
                tree.leaf_of.append(tree.new(i, None, node))
                if unlinked:
                    tree.link[unlinked] = node
                    unlinked = 0
            else:
                length = tree.edge_length(child, i + 1)
                if size >= length:  # go down by counting
                    node, edge, size = child, edge + length, size - length
                    continue
                if s[tree.begin[child] + size] == symbol:
                    size += 1
                    if unlinked:
                        tree.link[unlinked] = node
                    if traced:
                        tree.trace.append((i + 1, i - waiting + 2, 3))
                    break
                middle = tree.new(tree.begin[child], tree.begin[child] + size, node)
                tree.begin[child] += size
                tree.parent[child] = middle
                tree.children[middle][s[tree.begin[child]]] = child
                tree.leaf_of.append(tree.new(i, None, middle))
                if unlinked:
                    tree.link[unlinked] = middle
                unlinked = middle
            if traced:
                tree.trace.append((i + 1, i - waiting + 2, 2))
            waiting -= 1
            if not node and size:
                size -= 1
                edge = i - waiting + 1
            elif node:
                node = tree.link[node]
    return tree
