"""Depth-first search with low links, iterative and deterministic, for groups that fit one task."""

from __future__ import annotations

import numpy as np
import pandas as pd

TREE, FROND, REVERSE, CROSS = "tree", "frond", "reverse_frond", "cross"


def search(ids: list[int], edges: list[tuple[int, int]]) -> tuple[dict[int, tuple], list[tuple[int, int, str]], dict[int, int]]:
    """One pass over nodes and their successors in ascending order of id.

    Returns node -> (component, num, lowlink, parent or None), edges with their kinds, and
    component -> order of emission: a component comes after those it leads to. A component is
    named by its smallest member. Kinds: tree edges, fronds (to an ancestor), reverse fronds (to a
    descendant reached otherwise), cross links (to another branch or tree).
    """
    nodes = sorted(set(ids) | {x for e in edges for x in e})
    at = {v: i for i, v in enumerate(nodes)}
    out: list[list[int]] = [[] for _ in nodes]
    for a, b in sorted(set(edges)):
        out[at[a]].append(at[b])
    n = len(nodes)
    num, low, parent, comp, end = [0] * n, [0] * n, [-1] * n, [-1] * n, [0] * n
    on_stack, stack, kinds, emitted, clock = [False] * n, [], [], {}, 0
    for root in range(n):
        if num[root]:
            continue
        work = [(root, iter(out[root]))]
        clock += 1
        num[root] = low[root] = clock
        stack.append(root)
        on_stack[root] = True
        while work:
            v, rest = work[-1]
            for w in rest:
                if not num[w]:
                    kinds.append((nodes[v], nodes[w], TREE))
                    clock += 1
                    num[w] = low[w] = clock
                    parent[w] = v
                    stack.append(w)
                    on_stack[w] = True
                    work.append((w, iter(out[w])))
                    break
                if num[w] <= num[v] and not end[w]:
                    kinds.append((nodes[v], nodes[w], FROND))
                else:
                    kinds.append((nodes[v], nodes[w], REVERSE if num[w] > num[v] else CROSS))
                if on_stack[w]:
                    low[v] = min(low[v], num[w])
            else:
                work.pop()
                end[v] = 1
                if work:
                    low[work[-1][0]] = min(low[work[-1][0]], low[v])
                if low[v] == num[v]:
                    members = []
                    while True:
                        w = stack.pop()
                        on_stack[w] = False
                        members.append(w)
                        if w == v:
                            break
                    name = nodes[min(members)]
                    emitted[name] = len(emitted)
                    for w in members:
                        comp[w] = name
    found = {nodes[i]: (comp[i], num[i], low[i], nodes[parent[i]] if parent[i] >= 0 else None) for i in range(n)}
    return found, kinds, emitted


def components_of(src: np.ndarray, dst: np.ndarray, ids: np.ndarray) -> pd.DataFrame:
    """(id, comp, pos): pos counts components in order of emission, so heads come before tails."""
    found, _, emitted = search(ids.tolist(), list(zip(src.tolist(), dst.tolist())))
    rows = [(v, c, emitted[c]) for v, (c, _, _, _) in found.items()]
    return pd.DataFrame(rows, columns=["id", "comp", "pos"]).astype("int64")
