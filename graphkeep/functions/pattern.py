"""Small labelled patterns."""

from __future__ import annotations

import itertools
from dataclasses import dataclass


@dataclass(frozen=True)
class Pattern:
    """nodes: (name, label or None for any); edges: (name, name). Must be connected."""

    nodes: tuple[tuple[str, str | None], ...]
    edges: tuple[tuple[str, str], ...]

    def __post_init__(self):
        object.__setattr__(self, "nodes", tuple(dict(self.nodes).items()))
        object.__setattr__(self, "edges", tuple(dict.fromkeys(tuple(e) for e in self.edges)))
        names = set(self.labels)
        if not names or any(x not in names for e in self.edges for x in e):
            raise ValueError("a pattern has nodes, and its edges join them")
        if self._distances(next(iter(names))).keys() != names:
            raise ValueError("a pattern must be connected: matches of others aren't local to an update")

    @property
    def labels(self) -> dict[str, str | None]:
        return dict(self.nodes)

    def _distances(self, start: str) -> dict[str, int]:
        near: dict[str, set[str]] = {n: set() for n in self.labels}
        for a, b in self.edges:
            near[a].add(b)
            near[b].add(a)
        seen, queue = {start: 0}, [start]
        while queue:
            x = queue.pop(0)
            for y in sorted(near[x] - seen.keys()):
                seen[y] = seen[x] + 1
                queue.append(y)
        return seen

    def diameter(self) -> int:
        """The longest shortest path, directions ignored."""
        return max(max(self._distances(n).values()) for n in self.labels)

    def size(self) -> dict[str, int]:
        return {"nodes": len(self.nodes), "edges": len(self.edges), "diameter": self.diameter()}

    def automorphisms(self) -> list[dict[str, str]]:
        """Renamings of nodes that keep labels and edges."""
        names, edges = list(self.labels), set(self.edges)
        found = []
        for image in itertools.permutations(names):
            m = dict(zip(names, image))
            if all(self.labels[a] == self.labels[m[a]] for a in names) and {(m[a], m[b]) for a, b in edges} == edges:
                found.append(m)
        return found

    def order(self, first: int) -> list[int]:
        """Edge numbers from the given one on, each touching a node of the edges before it."""
        done, names = [first], set(self.edges[first])
        while len(done) < len(self.edges):
            rest = [i for i in range(len(self.edges)) if i not in done]
            # Edges that close a cycle come first: they only filter.
            best = max(rest, key=lambda i: (len(set(self.edges[i]) & names), -i))
            done.append(best)
            names |= set(self.edges[best])
        return done


def pattern(nodes: dict[str, str | None], edges: list[tuple[str, str]]) -> Pattern:
    return Pattern(tuple(nodes.items()), tuple(edges))
