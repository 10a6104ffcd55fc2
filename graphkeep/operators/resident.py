"""Sequential engines for graphs that fit the driver's memory, with their state kept between batches.

A job costs a tenth of a second or more before it touches a row, and a batch of updates takes some
dozens of them. Graphs of up to MAX_ROWS rows can instead be held in hash maps and kept up to date
by the queue algorithms themselves: level() for keyword search and path queries, where entries are
settled by a heap in order of distance, and a component engine with ranks. Larger graphs are
refused; the DataFrame operators take any size.

one_by_one() needs no driver: no update tells on another weak component, so these get engines of
their own, in tasks.
"""

from __future__ import annotations

import heapq
from collections import defaultdict
from collections.abc import Callable, Iterable, Iterator
from itertools import zip_longest

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep.functions.pattern import Pattern
from graphkeep.functions.regex import Nfa, build_nfa
from graphkeep.model import Delta, Graph
from graphkeep.operators import scc
from graphkeep.operators.kws import KeywordQuery
from graphkeep.operators.lowlink import search
from graphkeep.plans.iterate import cut

MAX_ROWS = 20_000_000
#: Rows (nodes, edges and updates) of a weak component that an engine in a task takes at most.
TASK_ROWS = 1_000_000
#: Rows of the components that are dealt to a call, on average.
CALL_ROWS = 20_000
#: Entries that a path query's engine may come to in a task; its sources are dealt out accordingly.
ENTRIES = 2_000_000
Edge = tuple[int, int]


def _pull(df: DataFrame, columns: list[str]) -> list[tuple]:
    table = df.select(*columns).toArrow()
    return list(zip(*(table[c].to_pylist() for c in columns)))


def pull_graph(graph: Graph) -> tuple[dict[int, str], list[Edge]]:
    if (n := graph.vertices.count() + graph.edges.count()) > MAX_ROWS:
        raise ValueError(f"{n} rows; a resident engine takes at most {MAX_ROWS}")
    return dict(_pull(graph.vertices, ["id", "label"])), _pull(graph.edges, ["src", "dst"])


def pull_delta(delta: Delta) -> tuple[list[Edge], list[Edge], dict[int, str]]:
    return _pull(delta.inserts, ["src", "dst"]), _pull(delta.deletes, ["src", "dst"]), dict(_pull(delta.new_vertices, ["id", "label"]))


def in_turn(inserts: list[Edge], deletes: list[Edge]) -> list[tuple[str, Edge]]:
    """A batch as single updates in order of the edges, insertions and deletions in turn."""
    both = zip_longest((("+", e) for e in sorted(inserts)), (("-", e) for e in sorted(deletes)))
    return [x for pair in both for x in pair if x is not None]


def one_by_one(graph: Graph, delta: Delta, start: Callable, schema: str, wide: Callable, owner: str | None = None) -> DataFrame:
    """The answers after all updates of a batch, one after the other, in turn within each group that no
    edge leaves (see scc.apart()).

    start(labels, edges) gives the engines that together hold a group's answer. A group of more than
    TASK_ROWS rows goes to wide(graph, delta), which applies its updates by DataFrames.
    """
    vertices = graph.vertices.unionByName(delta.new_vertices)
    parts = [graph.edges.withColumn("op", F.lit("")), delta.deletes.withColumn("op", F.lit("-")), delta.inserts.withColumn("op", F.lit("+"))]
    edges = parts[0].unionByName(parts[1]).unionByName(parts[2])
    group = scc.apart(vertices.select("id").distinct(), edges, owner)
    edges = cut(edges.join(group.withColumnRenamed("id", "src"), "src"), "unit-edges")
    nodes = cut(vertices.join(group, "id"), "unit-nodes")
    large, n, rows = scc._too_large([edges, nodes], "g", TASK_ROWS)
    bins = max(1, -(-rows // CALL_ROWS))
    columns = [c.split()[0] for c in schema.split(", ")]

    def run(keys: tuple, e: pd.DataFrame, v: pd.DataFrame) -> pd.DataFrame:
        links = {g: x for g, x in e.groupby("g")}
        done, rows = [], []
        for g, x in v.groupby("g"):
            by_op = {"": [], "+": [], "-": []}
            if g in links:
                for op, a, b in zip(*(links[g][c].tolist() for c in ("op", "src", "dst"))):
                    by_op[op].append((a, b))
            for engine in start(dict(zip(x["id"].tolist(), x["label"].tolist())), by_op[""]):
                for op, edge in in_turn(by_op["+"], by_op["-"]):
                    engine.apply([edge] if op == "+" else [], [edge] if op == "-" else [], {})
                rows += engine.rows()
                if len(rows) > CALL_ROWS:
                    done.append(pd.DataFrame(rows, columns=columns))
                    rows = []
        return pd.concat([*done, pd.DataFrame(rows, columns=columns)]) if done else pd.DataFrame(rows, columns=columns)

    def dealt(df: DataFrame) -> DataFrame:
        small = df.join(large, "g", "left_anti") if n else df
        return small.withColumn("bin", F.pmod(F.xxhash64("g"), F.lit(bins).cast("bigint"))).repartition(min(bins, 2000), "bin")

    found = dealt(edges).groupBy("bin").cogroup(dealt(nodes).groupBy("bin")).applyInPandas(run, schema)
    if n:
        held, these = cut(edges.join(large, "g", "left_semi"), "unit-wide"), cut(nodes.join(large, "g", "left_semi").select("id", "label"), "unit-wide")
        of = {op: held.where(F.col("op") == op).select("src", "dst") for op in ("", "+", "-")}
        rest = wide(Graph(these, of[""]), Delta(of["+"], of["-"], these.limit(0)))
        found = found.unionByName(rest.select(*columns))
    return found


def by_sources(labels: dict[int, str], edges: list[Edge], regex: str) -> Iterator[Rpq]:
    """Engines of a path query that share out its sources, so that none has more than ENTRIES entries a state."""
    some = max(1, ENTRIES // max(1, len(labels)))
    nodes = sorted(labels)
    for i in range(0, len(nodes), some):
        yield Rpq(labels, edges, regex, nodes[i : i + some])


class Adjacency:
    def __init__(self, labels: dict[int, str], edges: Iterable[Edge]):
        self.labels = dict(labels)
        self.out: dict[int, set[int]] = defaultdict(set)
        self.into: dict[int, set[int]] = defaultdict(set)
        for a, b in edges:
            self.out[a].add(b)
            self.into[b].add(a)

    def change(self, inserts: list[Edge], deletes: list[Edge], new: dict[int, str]) -> tuple[list[Edge], list[Edge], list[int]]:
        """Applies a batch; returns what it really inserted, deleted and brought."""
        fresh = [v for v in new if v not in self.labels]
        self.labels |= {v: new[v] for v in fresh}
        gone = [(a, b) for a, b in deletes if b in self.out.get(a, ())]
        for a, b in gone:
            self.out[a].discard(b)
            self.into[b].discard(a)
        came = [(a, b) for a, b in dict.fromkeys(inserts) if b not in self.out.get(a, ())]
        for a, b in came:
            self.out[a].add(b)
            self.into[b].add(a)
        return came, gone, fresh


class Levels:
    """Distances in groups (a keyword, or a source), under changes of the links between entries.

    onward(x) and back(x) list the entries that follow x, or that it follows, in the graph as it is.
    """

    def __init__(self, onward: Callable, back: Callable, bound: float = float("inf")):
        self.onward, self.back, self.bound = onward, back, bound
        self.dist: dict = {}  # (group, entry) -> distance
        self.at: dict = defaultdict(set)  # entry -> groups that reach it
        self.first: dict = {}  # starts and their distances
        self.settled = 0

    def _put(self, g, x, d) -> None:
        self.dist[g, x] = d
        self.at[x].add(g)

    def batch(self, starts: dict) -> None:
        """starts: (group, entry) -> distance, equal for all."""
        self.first = dict(starts)
        frontier = list(starts)
        for g, x in frontier:
            self._put(g, x, starts[g, x])
        d = next(iter(starts.values()), 0)
        while frontier and d < self.bound:
            d += 1
            wave = []
            for g, x in frontier:
                for y in self.onward(x):
                    if (g, y) not in self.dist:
                        self._put(g, y, d)
                        wave.append((g, y))
            frontier = wave

    def change(self, lost: list[tuple], won: list[tuple], starts: dict) -> dict:
        """Links lost and won, as (entry, entry), and new starts; the links in onward and back are the
        new ones. Returns (group, entry) -> distance before, None if new, for all that changed."""
        dist, before = self.dist, {}
        # Entries without a supporter one step nearer lose their distance, nearest first.
        queue = [(d, g, y) for x, y in lost for g in self.at[x] if (d := dist.get((g, y))) is not None and dist[g, x] + 1 == d]
        heapq.heapify(queue)
        fallen = {}
        while queue:
            d, g, y = heapq.heappop(queue)
            if (g, y) in fallen or self.first.get((g, y)) == d:
                continue
            if any(dist.get((g, x)) == d - 1 and (g, x) not in fallen for x in self.back(y)):
                continue
            fallen[g, y] = d
            for z in self.onward(y):
                if dist.get((g, z)) == d + 1:
                    heapq.heappush(queue, (d + 1, g, z))
        for (g, y), d in fallen.items():
            before[g, y] = d
            del dist[g, y]
            self.at[y].discard(g)
        # What firm entries offer to fallen ones and across new links; then nearest first, each once.
        queue = [(d, g, x) for (g, x), d in starts.items()]
        self.first |= starts
        for g, y in fallen:
            near = [dist[g, x] for x in self.back(y) if (g, x) in dist]
            if near and min(near) < self.bound:
                queue.append((min(near) + 1, g, y))
        for x, y in won:
            queue += [(dist[g, x] + 1, g, y) for g in self.at[x] if dist[g, x] < self.bound]
        heapq.heapify(queue)
        while queue:
            d, g, y = heapq.heappop(queue)
            old = dist.get((g, y))
            if old is not None and old <= d:
                continue
            before.setdefault((g, y), old)
            self._put(g, y, d)
            self.settled += 1
            if d < self.bound:
                for z in self.onward(y):
                    if dist.get((g, z), d + 2) > d + 1:
                        heapq.heappush(queue, (d + 1, g, z))
        return {k: d for k, d in before.items() if dist.get(k) != d}


class Kws:
    """Keyword search by label; answers() are root -> total."""

    def __init__(self, labels: dict[int, str], edges: Iterable[Edge], query: KeywordQuery):
        self.query, self.adj = query, Adjacency(labels, edges)
        self.levels = Levels(lambda x: self.adj.into.get(x, ()), lambda x: self.adj.out.get(x, ()), query.bound)
        self.levels.batch(self._starts(labels))

    def _starts(self, nodes: Iterable[int]) -> dict:
        return {(self.adj.labels[v], v): 0 for v in nodes if self.adj.labels[v] in self.query.keywords}

    def _total(self, dist: Callable, v: int) -> int | None:
        found = [dist((k, v)) for k in self.query.keywords]
        return None if None in found else sum(found)

    def rows(self) -> list[tuple[int, int]]:
        return list(self.answers().items())

    def answers(self) -> dict[int, int]:
        roots = (v for v, g in self.levels.at.items() if len(g) == len(self.query.keywords))
        return {v: self._total(self.levels.dist.get, v) for v in roots}

    def apply(self, inserts: list[Edge], deletes: list[Edge], new: dict[int, str]) -> list[tuple[int, int, str]]:
        """Change rows (root, total, op)."""
        came, gone, fresh = self.adj.change(inserts, deletes, new)
        turned = lambda edges: [(b, a) for a, b in edges]
        changed = self.levels.change(turned(gone), turned(came), self._starts(fresh))
        out = []
        for v in {v for _, v in changed}:
            old = self._total(lambda k: changed[k] if k in changed else self.levels.dist.get(k), v)
            now = self._total(self.levels.dist.get, v)
            if old != now:
                out += [(v, old, "-")] * (old is not None) + [(v, now, "+")] * (now is not None)
        return out


class Rpq:
    """Path queries; answers() are pairs (u, v)."""

    def __init__(self, labels: dict[int, str], edges: Iterable[Edge], regex: str, sources: Iterable[int] | None = None):
        self.nfa: Nfa = build_nfa(regex)
        self.adj = Adjacency(labels, edges)
        self.next: dict[tuple[int, str], list[int]] = defaultdict(list)
        self.prev: dict[int, list[tuple[int, str]]] = defaultdict(list)
        for s, label, t in self.nfa.transitions:
            self.next[s, label].append(t)
            self.prev[t].append((s, label))
        self.sources = None if sources is None else set(sources)
        self.levels = Levels(self._onward, self._back)
        self.levels.batch(self._starts(labels))

    def _onward(self, x: tuple[int, int]) -> list[tuple[int, int]]:
        v, s = x
        return [(w, t) for w in self.adj.out.get(v, ()) for t in self.next.get((s, self.adj.labels[w]), ())]

    def _back(self, x: tuple[int, int]) -> list[tuple[int, int]]:
        w, t = x
        states = [s for s, label in self.prev[t] if s and label == self.adj.labels[w]]
        return [(v, s) for v in self.adj.into.get(w, ()) for s in states]

    def _starts(self, nodes: Iterable[int]) -> dict:
        chosen = nodes if self.sources is None else (v for v in nodes if v in self.sources)
        return {(u, (u, s)): 1 for u in chosen for s in self.next.get((0, self.adj.labels[u]), ())}

    def _links(self, edges: list[Edge]) -> list[tuple]:
        return [((a, s), (b, t)) for a, b in edges for (s, label), ts in self.next.items() if s and label == self.adj.labels[b] for t in ts]

    def rows(self) -> list[Edge]:
        return list(self.answers())

    def answers(self) -> set[Edge]:
        return {(u, v) for u, (v, s) in self.levels.dist if s in self.nfa.finals}

    def apply(self, inserts: list[Edge], deletes: list[Edge], new: dict[int, str]) -> list[tuple[int, int, str]]:
        """Change rows (u, v, op)."""
        came, gone, fresh = self.adj.change(inserts, deletes, new)
        changed = self.levels.change(self._links(gone), self._links(came), self._starts(fresh))
        out, dist, finals = [], self.levels.dist, sorted(self.nfa.finals - {0})
        for u, v in {(u, v) for u, (v, _) in changed}:
            keys = [(u, (v, s)) for s in finals]
            old = any((changed[k] if k in changed else dist.get(k)) is not None for k in keys)
            now = any(k in dist for k in keys)
            out += [(u, v, "+" if now else "-")] * (old != now)
        return out


class Scc:
    """Components with ranks; answers() are node -> component, named by its smallest member.

    Ranks are tuples in lexical order, so the parts of a split component fit between its neighbours.
    """

    def __init__(self, labels: dict[int, str], edges: Iterable[Edge]):
        edges = list(edges)
        self.adj = Adjacency(labels, edges)
        found, _, order = search(list(labels), edges)
        self.comp = {v: c for v, (c, *_) in found.items()}
        self.rank = {c: (i,) for c, i in order.items()}
        self.members: dict[int, list[int]] = defaultdict(list)
        for v, c in self.comp.items():
            self.members[c].append(v)
        self.links: dict[int, dict[int, int]] = defaultdict(lambda: defaultdict(int))
        self.into: dict[int, set[int]] = defaultdict(set)
        for a, b in edges:
            self._link(self.comp[a], self.comp[b], 1)

    def _link(self, a: int, b: int, d: int) -> None:
        if a == b:
            return
        self.links[a][b] += d
        if self.links[a][b]:
            self.into[b].add(a)
        else:
            del self.links[a][b]
            self.into[b].discard(a)

    def rows(self) -> list[tuple[int, int]]:
        return list(self.comp.items())

    def answers(self) -> dict[int, int]:
        return self.comp

    def apply(self, inserts: list[Edge], deletes: list[Edge], new: dict[int, str]) -> list[tuple[int, int, str]]:
        """Change rows (id, comp, op)."""
        came, gone, fresh = self.adj.change(inserts, deletes, new)
        before: dict[int, int | None] = {}
        low = min(self.rank.values(), default=(0,))[0]
        for i, v in enumerate(sorted(fresh), 1):
            before[v], self.comp[v], self.members[v], self.rank[v] = None, v, [v], (low - i,)
        torn: dict[int, list[Edge]] = defaultdict(list)
        for a, b in gone:
            ca, cb = self.comp[a], self.comp[b]
            if ca == cb:
                torn[ca].append((a, b))
            self._link(ca, cb, -1)
        for a, b in came:
            self._link(self.comp[a], self.comp[b], 1)
        for c, lost in torn.items():
            if len(lost) > 1 or not self._reaches(*lost[0]):
                self._split(c, before)
        # The parts of a split component fit between its neighbours, so only new links can be wrong.
        wrong = [(x, y) for a, b in came if (x := self.comp[a]) != (y := self.comp[b]) and self.rank[x] < self.rank[y]]
        if len(set(wrong)) == 1:
            self._bring_up(*wrong[0], before)
        elif wrong:
            self._reorder(sorted((self.rank[x], self.rank[y]) for x, y in wrong), before)
        return [x for v, c in before.items() if c != self.comp[v] for x in ([(v, c, "-")] * (c is not None) + [(v, self.comp[v], "+")])]

    def _reaches(self, a: int, b: int) -> bool:
        """Whether a path leads from a to b within their component: two waves, the smaller one next."""
        c, comp = self.comp[a], self.comp
        seen, waves, ways = ({a}, {b}), [{a}, {b}], (self.adj.out, self.adj.into)
        while waves[0] and waves[1]:
            if a == b or seen[0] & waves[1] or seen[1] & waves[0]:
                return True
            i = len(waves[0]) > len(waves[1])
            waves[i] = {w for v in waves[i] for w in ways[i].get(v, ()) if comp[w] == c} - seen[i]
            seen[i].update(waves[i])
        return False

    def _split(self, c: int, before: dict) -> None:
        nodes = self.members[c]
        inside = set(nodes)
        found, _, order = search(nodes, [(a, b) for a in nodes for b in self.adj.out.get(a, ()) if b in inside])
        if len(order) == 1:
            return
        rank = self.rank.pop(c)
        for b in list(self.links.pop(c, {})):
            self.into[b].discard(c)
        for a in self.into.pop(c, set()):
            self.links[a].pop(c, None)
        del self.members[c]
        for part, i in order.items():
            self.rank[part] = (*rank, i)
        for v in nodes:
            before.setdefault(v, c)
            self.comp[v] = found[v][0]
            self.members[self.comp[v]].append(v)
        for v in nodes:
            for b in self.adj.out.get(v, ()):
                self._link(self.comp[v], self.comp[b], 1)
            for a in self.adj.into.get(v, ()):
                if a not in inside:
                    self._link(self.comp[a], self.comp[v], 1)

    def _near(self, start: int, links: dict, fits: Callable) -> set[int]:
        """The components that links lead to from start, through such as fit."""
        seen, stack = {start}, [start]
        while stack:
            for c in links.get(stack.pop(), ()):
                if c not in seen and fits(self.rank[c]):
                    seen.add(c)
                    stack.append(c)
        return seen

    def _bring_up(self, x: int, y: int, before: dict) -> None:
        """Order after one new link from x to the higher y: only what y leads to and what leads to x,
        between the two, is ranked anew, in the slots that it held; what does both becomes one."""
        lo, hi = self.rank[x], self.rank[y]
        below = self._near(y, self.links, lambda r: r >= lo)
        above = self._near(x, self.into, lambda r: r <= hi)
        slots = sorted(self.rank[c] for c in below | above)
        ring = below & above
        sides = [sorted(side - ring, key=self.rank.__getitem__) for side in (below, above)]
        for c in ring:
            del self.rank[c]
        self.rank |= dict(zip(sides[0], slots))
        self.rank |= dict(zip(reversed(sides[1]), reversed(slots)))
        if ring:
            to = min(ring)
            self.rank[to] = slots[len(sides[0])]
            for c in ring - {to}:
                self._merge(c, to, before)

    def _reorder(self, wrong: list[tuple], before: dict) -> None:
        windows: list[list] = []
        for lo, hi in wrong:
            if windows and lo <= windows[-1][1]:
                windows[-1][1] = max(windows[-1][1], hi)
            else:
                windows.append([lo, hi])
        at, ordered = 0, sorted((r, c) for c, r in self.rank.items())
        for lo, hi in windows:
            while ordered[at][0] < lo:
                at += 1
            area = []
            while at < len(ordered) and ordered[at][0] <= hi:
                area.append(ordered[at])
                at += 1
            inside = {c for _, c in area}
            found, _, order = search(list(inside), [(a, b) for a in inside for b in self.links.get(a, ()) if b in inside])
            for c in inside:
                del self.rank[c]
            for c, i in order.items():
                self.rank[c] = area[i][0]
            for c in inside:
                if (to := found[c][0]) != c:
                    self._merge(c, to, before)

    def _merge(self, c: int, to: int, before: dict) -> None:
        for v in self.members.pop(c):
            before.setdefault(v, c)
            self.comp[v] = to
            self.members[to].append(v)
        for b, n in self.links.pop(c, {}).items():
            self.into[b].discard(c)
            self._link(to, b, n)
        for a in self.into.pop(c, set()):
            n = self.links[a].pop(c)
            self._link(a, to, n)


class Iso:
    """Subgraphs like a pattern; answers() are match_key -> least map, as IsoState's answers().

    An insertion extends each pattern edge that it may play, so only its neighbourhood is searched;
    a deletion looks up the matches that use the edge.
    """

    def __init__(self, labels: dict[int, str], edges: Iterable[Edge], pattern: Pattern):
        if not pattern.edges:
            raise ValueError("a pattern without edges needs no engine")
        self.pattern, self.adj = pattern, Adjacency(labels, edges)
        self.plans = [self._plan(i) for i in range(len(pattern.edges))]
        self.names = list(pattern.labels)
        self.found: dict[str, set[tuple[int, ...]]] = defaultdict(set)  # key -> its maps
        self.uses: dict[Edge, set[str]] = defaultdict(set)
        first = min(range(len(pattern.edges)), key=lambda i: (self._fitting(i), i))
        for a in list(self.adj.out):
            for b in sorted(self.adj.out[a]):
                for m in self._extend(first, a, b):
                    self._put(m)

    def _fitting(self, i: int) -> int:
        a = self.pattern.labels[self.pattern.edges[i][0]]
        return len(self.adj.labels) if a is None else sum(x == a for x in self.adj.labels.values())

    def _plan(self, i: int) -> list[int]:
        """Pattern edges from the i-th on, each connected with those before it."""
        return self.pattern.order(i)

    def _fits(self, name: str, v: int, m: dict[str, int]) -> bool:
        want = self.pattern.labels[name]
        return (want is None or self.adj.labels.get(v) == want) and v not in m.values()

    def _extend(self, i: int, a: int, b: int) -> Iterator[dict[str, int]]:
        """Maps in which pattern edge i is a -> b."""
        x, y = self.pattern.edges[i]
        if (x == y) != (a == b) or not self._fits(x, a, {}):
            return
        start = {x: a}
        if x != y:
            if not self._fits(y, b, start):
                return
            start[y] = b
        yield from self._grow(self.plans[i][1:], start)

    def _grow(self, rest: list[int], m: dict[str, int]) -> Iterator[dict[str, int]]:
        if not rest:
            yield m
            return
        x, y = self.pattern.edges[rest[0]]
        if x in m and y in m:
            if m[y] in self.adj.out.get(m[x], ()):
                yield from self._grow(rest[1:], m)
            return
        known, new = (x, y) if x in m else (y, x)
        for v in self.adj.out.get(m[known], ()) if known == x else self.adj.into.get(m[known], ()):
            if self._fits(new, v, m):
                yield from self._grow(rest[1:], m | {new: v})

    def _edges(self, m: dict[str, int]) -> list[Edge]:
        return sorted((m[a], m[b]) for a, b in self.pattern.edges)

    def _put(self, m: dict[str, int]) -> str:
        edges = self._edges(m)
        key = " ".join(f"{a}>{b}" for a, b in edges)
        self.found[key].add(tuple(m[n] for n in self.names))
        for e in edges:
            self.uses[e].add(key)
        return key

    def rows(self) -> list[tuple]:
        return [(*m, k) for k, m in self.answers().items()]

    def answers(self) -> dict[str, tuple[int, ...]]:
        return {k: min(maps) for k, maps in self.found.items()}

    def apply(self, inserts: list[Edge], deletes: list[Edge], new: dict[int, str]) -> list[tuple]:
        """Change rows (the map's nodes, match_key, op)."""
        came, gone, _ = self.adj.change(inserts, deletes, new)
        out = []
        for e in gone:
            for key in list(self.uses.get(e, ())):
                maps = self.found.pop(key)
                out.append((*min(maps), key, "-"))
                for pair in key.split(" "):
                    a, b = map(int, pair.split(">"))
                    self.uses[a, b].discard(key)
            self.uses.pop(e, None)
        keys = {self._put(m) for a, b in came for i in range(len(self.pattern.edges)) for m in self._extend(i, a, b)}
        return out + [(*min(self.found[k]), k, "+") for k in sorted(keys)]
