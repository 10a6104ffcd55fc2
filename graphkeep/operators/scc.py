"""Strongly connected components, kept up to date through the contracted graph.

State: comp (id, comp), comp being the smallest member; q_edge (csrc, cdst, cnt), the number of
edges between two components; q_rank (comp, rank), unique numbers that fall along every edge of
the contracted graph; and, if asked for, cert (comp, id, out_from, in_to), a tree out of each
component's pivot and one into it, which certify that it holds together.

A batch first settles what happens inside old components: only those that lost an edge are
searched again, with certificates only those that lost an edge of a tree; every other deletion is
accepted as it is. Then between components: an insertion from a higher to a lower rank bumps a
counter; one in the wrong order spans a window of ranks. Windows that overlap are joined, and
within each the components that a wrong edge's head reaches and those that reach its tail are
found: only these are ranked anew, in the slots that they held, and only those on both sides are
searched for cycles.

Sequential searches run as grouped kernels, in parallel over components or windows, and only on
groups of a checked size, dealt to as many calls as their rows need; beyond it the distributed
search takes over.
"""

from __future__ import annotations

from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep.model import Delta, Graph, delta_of
from graphkeep.operators.lowlink import components_of, search
from graphkeep.plans.iterate import LOCAL_ROWS, cut, cut_counted, held_rows, union_all
from graphkeep.plans.order import merge_intervals, numbered, previous

#: Rows (nodes and edges) that a sequential search takes in one task at most.
KERNEL_ROWS = 4_000_000
#: Rows that lowlink() searches in one task, if groups of nodes share no edge and can be searched apart.
SINGLE_ROWS = 200_000
#: Rows of the groups that are dealt to a call of lowlink()'s, on average.
CALL_ROWS = 50_000
#: Calls that the groups of a kernel are dealt to at least.
BINS = 128
#: Distance between neighbouring ranks of a fresh numbering.
RANK_STEP = 1 << 20


@dataclass(frozen=True)
class SccState:
    graph: Graph
    comp: DataFrame
    q_edge: DataFrame
    q_rank: DataFrame
    stats: dict = field(default_factory=dict)
    cert: DataFrame | None = None

    def answers(self) -> DataFrame:
        return self.comp

    def sizes(self) -> DataFrame:
        """(comp, size) of every component."""
        return self.comp.groupBy("comp").agg(F.count(F.lit(1)).alias("size"))

    def members(self) -> DataFrame:
        return self.comp.groupBy("comp").agg(F.count(F.lit(1)).alias("size"), F.sort_array(F.collect_list("id")).alias("members"))

    def aux(self) -> dict[str, DataFrame]:
        return {"comp": self.comp, "q_edge": self.q_edge, "q_rank": self.q_rank}


def _all_nodes(graph: Graph) -> DataFrame:
    return graph.vertices.select("id").distinct()


def weak_components(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(id, wcc): the smallest node reachable when directions are ignored."""
    both = cut(edges.select("src", "dst").union(edges.select("dst", "src")).distinct(), "wcc-edges")
    labels, n_nodes = cut_counted(nodes.select("id", F.col("id").alias("wcc")), "wcc")
    n = 1
    while n:
        near = both.join(labels, F.col("src") == F.col("id")).groupBy("dst").agg(F.min("wcc").alias("near"))
        lower = labels.join(near, F.col("id") == F.col("dst"), "left").select("id", "wcc", F.least("wcc", "near").alias("low"))
        jump = lower.select(F.col("id").alias("j"), F.col("low").alias("to"))
        after = lower.join(jump, F.col("low") == F.col("j")).select("id", F.col("wcc").alias("was"), F.least("low", "to").alias("wcc"))
        seen = cut(after, "wcc", n_nodes <= LOCAL_ROWS)
        n = 0 if seen.where("was <> wcc").isEmpty() else 1
        labels = seen.select("id", "wcc")
    return labels


def apart(nodes: DataFrame, edges: DataFrame, owner: str | None = None) -> DataFrame:
    """(id, g): groups of nodes that no edge leaves. owner is an expression of a node {} that is tried
    first; if an edge leads from one owner to another, the groups are the weak components."""
    if owner and edges.where(f"{owner.format('src')} <> {owner.format('dst')}").isEmpty():
        return nodes.select("id", F.expr(owner.format("id")).cast("bigint").alias("g"))
    return weak_components(nodes, edges).withColumnRenamed("wcc", "g")


def _sizes(grouped: list[DataFrame], key: str) -> DataFrame:
    """(key, rows) of each group over all tables."""
    parts = [x.groupBy(F.col(key).cast("bigint").alias(key)).agg(F.count(F.lit(1)).alias("rows")) for x in grouped]
    return union_all(parts).groupBy(key).agg(F.sum("rows").cast("bigint").alias("rows"))


def _too_large(grouped: list[DataFrame], key: str, most: int | None = None) -> tuple[DataFrame | None, int, int]:
    """(the groups that don't fit a task, how many these are, rows of all groups)."""
    held, most = [held_rows(x) for x in grouped], KERNEL_ROWS if most is None else most
    if None not in held and sum(held) <= most:
        return None, 0, sum(held)
    sizes = _sizes(grouped, key)
    rows, n = sizes.agg(F.sum("rows"), F.count(F.when(F.col("rows") > most, 1))).first()
    return cut(sizes.where(F.col("rows") > most).select(key), "scc-large") if n else None, n, rows or 0


def _bin(key: str, rows: int) -> Column:
    """The call that a group is dealt to: as many as keep the mean load at a quarter of a task's."""
    return F.pmod(F.xxhash64(F.col(key).cast("bigint")), F.lit(max(BINS, -(-4 * rows // KERNEL_ROWS))).cast("bigint"))


def _kernel(grouped_edges: DataFrame, grouped_nodes: DataFrame, key: str, rows: int) -> DataFrame:
    """(key, id, comp, pos) by sequential searches of groups that share no node and fit a task each;
    rows is what they have together.

    A call of Python costs more than the search of a small group, so groups are dealt to calls; pos
    then orders the components of a group, but doesn't count them.
    """

    def run(keys: tuple, edges: pd.DataFrame, nodes: pd.DataFrame) -> pd.DataFrame:
        found = components_of(edges["src"].to_numpy(), edges["dst"].to_numpy(), nodes["id"].to_numpy())
        return nodes[[key, "id"]].merge(found, on="id")

    group = F.col(key).cast("bigint").alias(key)
    a = grouped_edges.select(group, "src", "dst").withColumn("bin", _bin(key, rows))
    b = grouped_nodes.select(group, "id").withColumn("bin", _bin(key, rows))
    return a.groupBy("bin").cogroup(b.groupBy("bin")).applyInPandas(run, f"{key} long, id long, comp long, pos long")


def _searched(edges: DataFrame, nodes: DataFrame, key: str) -> DataFrame:
    """(key, id, comp, pos) of groups of any size: kernels for those that fit a task, the distributed
    search for the others."""
    large, n, rows = _too_large([edges, nodes], key)
    if not n:
        return _kernel(edges, nodes, key, rows)
    small = _kernel(edges.join(large, key, "left_anti"), nodes.join(large, key, "left_anti"), key, rows)
    wide_nodes, wide_edges = nodes.join(large, key, "left_semi"), cut(edges.join(large, key, "left_semi").select("src", "dst"), "scc-wide", small=False)
    found = distributed(wide_nodes.select("id"), wide_edges)
    level = ranks(found, quotient(wide_edges, found)).select("comp", F.col("rank").alias("pos"))
    wide = found.join(level, "comp").join(wide_nodes.select(F.col(key).cast("bigint").alias(key), "id"), "id")
    return small.unionByName(wide.select(key, "id", "comp", "pos"))


def _fits(edges: DataFrame, nodes: DataFrame, key: str, what: str) -> None:
    _, n, _ = _too_large([edges, nodes], key)
    if n:
        raise ValueError(f"{what} takes groups of at most {KERNEL_ROWS} nodes and edges; {n} have more")


def lowlink(graph: Graph, split: bool = False, owner: str | None = None) -> tuple[DataFrame, DataFrame]:
    """The sequential batch search: dfs_node (id, comp, num, lowlink, parent) and dfs_edge (src, dst, kind).

    A search of a larger graph is put together from those of groups that no edge leaves (see apart()):
    it visits each group as if it were alone, only the numbers of its trees follow in order of their
    roots. With split each weak component is numbered from 1. Refused if a weak component doesn't fit
    a task; batch() takes any size.
    """
    nodes, n_nodes = cut_counted(_all_nodes(graph), "nodes")
    edges, n_edges = cut_counted(graph.edges.select("src", "dst"), "edges")
    rows = n_nodes + n_edges
    whole = not split and rows <= min(SINGLE_ROWS, KERNEL_ROWS)
    group = nodes.withColumn("g", F.lit(0).cast("bigint")) if whole else apart(nodes, edges, None if split else owner)
    edges = cut(edges.join(group.withColumnRenamed("id", "src"), "src").select("g", "src", "dst"), "dfs-edges", rows <= LOCAL_ROWS)
    _fits(edges, group, "g", "a sequential search")
    bins = 1 if whole else -(-rows // CALL_ROWS)
    schema = "what string, a long, b long, c long, d long, e long, f long, kind string"

    def run(keys: tuple, e: pd.DataFrame, v: pd.DataFrame) -> pd.DataFrame:
        rows, parts = [], v.groupby("g") if split else [(0, v)]
        links = {g: x for g, x in e.groupby("g")} if split else {0: e}
        for g, x in parts:
            pairs = list(zip(links[g]["src"].tolist(), links[g]["dst"].tolist())) if g in links else []
            found, kinds, _ = search(x["id"].tolist(), pairs)
            root: dict[int, int] = {}
            for i, (c, n, low, p) in sorted(found.items(), key=lambda y: y[1][1]):
                root[i] = i if p is None else root[p]
                rows.append(("node", i, c, n, low, p, root[i], None))
            rows += [("edge", s, t, None, None, None, None, k) for s, t, k in kinds]
        out = pd.DataFrame(rows, columns=["what", *"abcdef", "kind"])
        return out.astype({x: "Int64" for x in "abcdef"})

    def dealt(df: DataFrame) -> DataFrame:
        return df.withColumn("bin", F.pmod(F.xxhash64("g"), F.lit(bins).cast("bigint"))).repartition(min(bins, 2000), "bin").groupBy("bin")

    both = dealt(edges).cogroup(dealt(group.select("g", "id")))
    got = cut(both.applyInPandas(run, schema), "dfs", rows <= LOCAL_ROWS)
    node = got.where("what = 'node'").selectExpr("a AS id", "b AS comp", "c AS num", "d AS lowlink", "e AS parent", "f AS root")
    if not (whole or split):
        placed = numbered(node, ["root", "num"], "n", "dfs-order")
        node = placed.selectExpr("id", "comp", "n AS num", "n - (num - lowlink) AS lowlink", "parent")
    return node.select("id", "comp", "num", "lowlink", "parent"), got.where("what = 'edge'").selectExpr("a AS src", "b AS dst", "kind")


def _between(edges: DataFrame, nodes: DataFrame) -> DataFrame:
    """Edges with both ends among the nodes."""
    return edges.join(nodes.select(F.col("id").alias("src")), "src", "left_semi").join(nodes.select(F.col("id").alias("dst")), "dst", "left_semi")


def distributed(nodes: DataFrame, edges: DataFrame) -> DataFrame:
    """(id, comp) without any sequential part: nodes without predecessors or successors are trimmed;
    the rest takes the smallest id that reaches it as colour, and what its own colour's node is
    reachable from within the colour is a component; repeat on what is left."""
    left, n_left = cut_counted(nodes.select("id").distinct(), "scc-left")
    edges = cut(_between(edges.where("src <> dst"), left), "scc-edges", n_left <= LOCAL_ROWS)
    done = []
    while n_left:
        n = 1
        while n and n_left:
            core = left.join(edges.select(F.col("src").alias("id")), "id", "left_semi").join(edges.select(F.col("dst").alias("id")), "id", "left_semi")
            single, n = cut_counted(left.join(core, "id", "left_anti"), "scc-single")
            if n:
                done.append(single.select("id", F.col("id").alias("comp")))
                left, n_left = cut_counted(core, "scc-left", n_left <= LOCAL_ROWS)
                edges = cut(_between(edges, left), "scc-edges", n_left <= LOCAL_ROWS)
        if not n_left:
            break
        colour, n = left.select("id", F.col("id").alias("c")), 1
        while n:
            near = edges.join(colour, F.col("src") == F.col("id")).groupBy("dst").agg(F.min("c").alias("near"))
            after = colour.join(near, F.col("id") == F.col("dst"), "left").select("id", F.col("c").alias("was"), F.least("c", "near").alias("c"))
            seen = cut(after, "scc-colour", n_left <= LOCAL_ROWS)
            n = 0 if seen.where("was <> c").isEmpty() else 1
            colour = seen.select("id", "c")
        inside = edges.join(colour.select(F.col("id").alias("src"), F.col("c").alias("cs")), "src").join(colour.select(F.col("id").alias("dst"), F.col("c").alias("cd")), "dst")
        inside = cut(inside.where("cs = cd").select("src", "dst"), "scc-inside", n_left <= LOCAL_ROWS)
        found, n = [cut(colour.where("id = c"), "scc-found")], 1
        while n:
            back = inside.join(found[-1], F.col("dst") == F.col("id")).select(F.col("src").alias("id"), "c").distinct()
            wave, n = cut_counted(back.join(union_all(found).select("id"), "id", "left_anti"), "scc-found", n <= LOCAL_ROWS)
            found.append(wave)
        got = union_all(found).select("id", F.col("c").alias("comp"))
        done.append(got)
        left, n_left = cut_counted(left.join(got, "id", "left_anti"), "scc-left", n_left <= LOCAL_ROWS)
        edges = cut(_between(edges, left), "scc-edges", n_left <= LOCAL_ROWS)
    comp = union_all(done) if done else nodes.select("id", F.col("id").alias("comp"))
    return cut(comp, "scc")


def quotient(edges: DataFrame, comp: DataFrame) -> DataFrame:
    """(csrc, cdst, cnt) of the edges between different components."""
    a = comp.select(F.col("id").alias("src"), F.col("comp").alias("csrc"))
    b = comp.select(F.col("id").alias("dst"), F.col("comp").alias("cdst"))
    return edges.join(a, "src").join(b, "dst").where("csrc <> cdst").groupBy("csrc", "cdst").agg(F.count(F.lit(1)).alias("cnt"))


def ranks(comps: DataFrame, q_edge: DataFrame) -> DataFrame:
    """(comp, rank) from scratch: sinks are peeled off level by level, ranks are unique and spaced."""
    left, edges = comps.select("comp").distinct(), q_edge.select("csrc", "cdst")
    levels, n, level = [], 1, 0
    left, n = cut_counted(left, "rank-left")
    edges = cut(edges, "rank-edges")
    while n:
        tails = edges.select(F.col("csrc").alias("comp")).distinct()
        sinks = cut(left.join(tails, "comp", "left_anti"), "rank-sinks")
        levels.append(sinks.withColumn("level", F.lit(level)))
        left, m = cut_counted(left.join(sinks, "comp", "left_anti"), "rank-left")
        if m == n:
            raise ValueError("the contracted graph has a cycle")
        n, level = m, level + 1
        edges = cut(edges.join(sinks.select(F.col("comp").alias("cdst")), "cdst", "left_anti"), "rank-edges")
    every = union_all(levels) if levels else comps.select("comp").withColumn("level", F.lit(0))
    return numbered(every, ["level", "comp"], "n", "rank-order").select("comp", (F.col("n") * RANK_STEP).alias("rank"))


def batch(graph: Graph, engine: str = "auto", certify: bool = False) -> SccState:
    """engine: "kernel" (one sequential search), "wcc" (one for each weak component), "superstep"
    (distributed), or "auto": the kernel up to KERNEL_ROWS rows, beyond it the distributed search.
    With certify the state carries certificates, which later batches keep up to date."""
    nodes, n_nodes = cut_counted(_all_nodes(graph), "nodes")
    edges, n_edges = cut_counted(graph.edges, "edges")
    graph = Graph(graph.vertices, edges)
    if engine == "auto":
        engine = "kernel" if n_nodes + n_edges <= KERNEL_ROWS else "superstep"
    if engine == "superstep":
        comp = distributed(nodes, edges)
        q_edge = cut(quotient(edges, comp), "q-edge")
        rank = cut(ranks(comp, q_edge), "q-rank")
    else:
        if engine == "wcc":
            wcc = weak_components(nodes, edges)
            grouped, members = edges.join(wcc.select(F.col("id").alias("src"), F.col("wcc").alias("g")), "src"), wcc.withColumnRenamed("wcc", "g")
        else:
            grouped, members = edges.withColumn("g", F.lit(0)), nodes.withColumn("g", F.lit(0))
            if n_nodes + n_edges > KERNEL_ROWS:
                raise ValueError(f"one search takes at most {KERNEL_ROWS} nodes and edges; there are {n_nodes + n_edges}")
        found = cut(_searched(grouped, members, "g") if engine == "wcc" else _kernel(grouped, members, "g", n_nodes + n_edges), "scc")
        comp = found.select("id", "comp")
        heads = found.where("id = comp").select("comp", "pos", "g")
        # Components of one place in the searches of different groups are unrelated.
        order = numbered(heads, ["pos", "g", "comp"], "n", "scc-order") if engine == "wcc" else heads.withColumn("n", F.col("pos") + 1)
        rank = cut(order.select("comp", (F.col("n") * RANK_STEP).cast("bigint").alias("rank")), "q-rank")
        q_edge = cut(quotient(edges, comp), "q-edge")
    return SccState(graph, comp, q_edge, rank, {}, certificates(comp, edges) if certify else None)


def classify(state_comp: DataFrame, edges: DataFrame) -> DataFrame:
    """(src, dst, csrc, cdst) of edges."""
    a = state_comp.select(F.col("id").alias("src"), F.col("comp").alias("csrc"))
    b = state_comp.select(F.col("id").alias("dst"), F.col("comp").alias("cdst"))
    return edges.join(a, "src").join(b, "dst").select("src", "dst", "csrc", "cdst")


def split_components(state: SccState, comps: DataFrame, edges: DataFrame) -> DataFrame:
    """(old, id, comp, pos): the components (column comp) searched again over the given edges."""
    members = state.comp.join(comps.select("comp").distinct(), "comp", "left_semi")
    inside = classify(members, edges).where("csrc = cdst").select(F.col("csrc").alias("old"), "src", "dst")
    inside, nodes = cut(inside, "scc-inside"), cut(members.select(F.col("comp").alias("old"), "id"), "scc-members")
    return _searched(inside, nodes, "old")


CERT = "comp long, id long, out_from long, in_to long"


def _trees(members: list[int], edges: list[tuple[int, int]]) -> list[tuple[int, int | None, int | None]]:
    """(id, parent in the tree out of the smallest member, parent in the tree into it), breadth first."""
    ways: list[dict[int, list[int]]] = [{}, {}]
    for a, b in sorted(edges):
        ways[0].setdefault(a, []).append(b)
        ways[1].setdefault(b, []).append(a)
    parents: list[dict[int, int | None]] = []
    for way in ways:
        seen: dict[int, int | None] = {min(members): None}
        wave = [min(members)]
        while wave:
            after = []
            for v in wave:
                for w in way.get(v, ()):
                    if w not in seen:
                        seen[w] = v
                        after.append(w)
            wave = after
        parents.append(seen)
    return [(v, parents[0][v], parents[1][v]) for v in members]


def certificates(comp: DataFrame, edges: DataFrame) -> DataFrame:
    """cert of the components with more than one member."""
    inside = cut(classify(comp, edges).where("csrc = cdst").select(F.col("csrc").alias("comp"), "src", "dst"), "cert-edges")
    nodes = cut(comp.join(inside.select("comp").distinct(), "comp", "left_semi").select("comp", "id"), "cert-nodes")
    large, n, rows = _too_large([inside, nodes], "comp")
    small_edges, small_nodes = (inside.join(large, "comp", "left_anti"), nodes.join(large, "comp", "left_anti")) if n else (inside, nodes)

    def run(keys: tuple, e: pd.DataFrame, v: pd.DataFrame) -> pd.DataFrame:
        links = {c: list(zip(x["src"].tolist(), x["dst"].tolist())) for c, x in e.groupby("comp")}
        out = [(c, *t) for c, x in v.groupby("comp") for t in _trees(x["id"].tolist(), links.get(c, []))]
        return pd.DataFrame(out, columns=["comp", "id", "out_from", "in_to"]).astype("Int64")

    pairs = small_edges.select("comp", "src", "dst").withColumn("bin", _bin("comp", rows)).groupBy("bin")
    cert = pairs.cogroup(small_nodes.withColumn("bin", _bin("comp", rows)).groupBy("bin")).applyInPandas(run, CERT)
    if n:
        wide, pivots = inside.join(large, "comp", "left_semi"), large.select("comp", F.col("comp").alias("id"))
        out = _spanning(wide, pivots, "src", "dst").withColumnRenamed("parent", "out_from")
        into = _spanning(wide, pivots, "dst", "src").withColumnRenamed("parent", "in_to")
        cert = cert.unionByName(out.join(into, ["comp", "id"]).select("comp", "id", "out_from", "in_to"))
    return cut(cert, "cert")


def _spanning(inside: DataFrame, pivots: DataFrame, a: str, b: str) -> DataFrame:
    """(comp, id, parent): breadth-first trees from the pivots, one round a level."""
    known, n = [cut(pivots.select("comp", "id", F.lit(None).cast("long").alias("parent")), "cert-level")], 1
    while n:
        at = known[-1].select(F.col("id").alias(a))
        step = inside.join(at, a).groupBy("comp", F.col(b).alias("id")).agg(F.min(a).alias("parent"))
        wave, n = cut_counted(step.join(union_all(known).select("id"), "id", "left_anti").select("comp", "id", "parent"), "cert-level", n <= LOCAL_ROWS)
        known.append(wave)
    return union_all(known)


def certified(state: SccState) -> DataFrame:
    """(comp, members, out_tree, in_tree) of components with more than one member: how many of them
    each tree reaches from the pivot along edges that the graph still has."""
    edges = state.graph.edges
    held = [
        state.cert.join(edges.select(F.col("src").alias("out_from"), F.col("dst").alias("id")), ["out_from", "id"], "left_semi").select("comp", "id", F.col("out_from").alias("up")),
        state.cert.join(edges.select(F.col("dst").alias("in_to"), F.col("src").alias("id")), ["in_to", "id"], "left_semi").select("comp", "id", F.col("in_to").alias("up")),
    ]
    sizes = state.sizes().where("size > 1").select("comp", F.col("size").alias("members"))
    for name, links in zip(("out_tree", "in_tree"), held):
        links = cut(links, "cert-links")
        known, n = [cut(sizes.select("comp", F.col("comp").alias("id")), "cert-seen")], 1
        while n:
            step = links.join(known[-1].select(F.col("id").alias("up"), "comp"), ["up", "comp"]).select("comp", "id").distinct()
            wave, n = cut_counted(step.join(union_all(known), ["comp", "id"], "left_anti"), "cert-seen", n <= LOCAL_ROWS)
            known.append(wave)
        sizes = sizes.join(union_all(known).groupBy("comp").agg(F.count(F.lit(1)).alias(name)), "comp")
    return sizes


def breaks(cert: DataFrame, lost: DataFrame) -> DataFrame:
    """(comp) of components that lose an edge (src, dst) of one of their trees."""
    out = cert.select("comp", F.col("id").alias("dst"), F.col("out_from").alias("src")).join(lost, ["src", "dst"], "left_semi")
    into = cert.select("comp", F.col("id").alias("src"), F.col("in_to").alias("dst")).join(lost, ["src", "dst"], "left_semi")
    return out.select("comp").union(into.select("comp")).distinct()


def two_sided(rank: dict[int, int], edges: list[tuple[int, int]]) -> list[tuple[int, int, int]]:
    """(component, new name, new rank) of the affected components of one window.

    Affected is what the heads of wrong-order edges reach and what reaches their tails. Those only
    reached take the lowest of the affected ranks in their old order, those that only reach the
    highest; between them come those on both sides, which alone can lie on new cycles. So ranks of
    the first kind never rise, of the second never fall, and no edge to the others turns.
    """
    ways: list[dict[int, list[int]]] = [{}, {}]
    for a, b in edges:
        ways[0].setdefault(a, []).append(b)
        ways[1].setdefault(b, []).append(a)
    wrong = [(a, b) for a, b in edges if rank[a] < rank[b]]
    sides: list[set[int]] = []
    for way, starts in ((ways[0], {b for _, b in wrong}), (ways[1], {a for a, _ in wrong})):
        seen, stack = set(starts), list(starts)
        while stack:
            for w in way.get(stack.pop(), ()):
                if w not in seen:
                    seen.add(w)
                    stack.append(w)
        sides.append(seen)
    ahead, back = sides
    both = ahead & back
    found, _, order = search(list(both), [(a, b) for a, b in edges if a in both and b in both]) if both else ({}, [], {})
    slots = sorted(rank[c] for c in ahead | back)
    first, last = sorted(ahead - both, key=rank.__getitem__), sorted(back - both, key=rank.__getitem__)
    out = [(c, c, r) for c, r in zip(first, slots)]
    middle = dict(zip(sorted(order, key=order.__getitem__), slots[len(first) :]))
    out += [(c, found[c][0], middle[found[c][0]]) for c in both]
    return out + [(c, c, r) for c, r in zip(last, slots[len(slots) - len(last) :])]


def _reordered(area: DataFrame, inside: DataFrame) -> DataFrame:
    """(id, comp, rank) of affected components: area (g, id, rank) and inside (g, src, dst) by window."""
    large, n, rows = _too_large([area, inside], "g")
    a, b = (area.join(large, "g", "left_anti"), inside.join(large, "g", "left_anti")) if n else (area, inside)

    def run(keys: tuple, v: pd.DataFrame, e: pd.DataFrame) -> pd.DataFrame:
        links = {g: list(zip(x["src"].tolist(), x["dst"].tolist())) for g, x in e.groupby("g")}
        out = [t for g, x in v.groupby("g") for t in two_sided(dict(zip(x["id"].tolist(), x["rank"].tolist())), links.get(g, []))]
        return pd.DataFrame(out, columns=["id", "comp", "rank"]).astype("int64")

    pairs = a.withColumn("bin", _bin("g", rows)).groupBy("bin").cogroup(b.withColumn("bin", _bin("g", rows)).groupBy("bin"))
    found = pairs.applyInPandas(run, "id long, comp long, rank long")
    if n:
        # Windows beyond a task are searched whole and ranked anew in their own slots.
        wide, links = area.join(large, "g", "left_semi"), cut(inside.join(large, "g", "left_semi"), "scc-wide", small=False)
        comp = distributed(wide.select("id"), links.select("src", "dst"))
        level = ranks(comp, quotient(links.select("src", "dst"), comp)).withColumnRenamed("rank", "level")
        heads = wide.join(level.select(F.col("comp").alias("id"), "level"), "id").select("g", "id", "level")
        place = Window.partitionBy("g")
        slots = wide.select("g", "rank", F.row_number().over(place.orderBy("rank")).alias("n"))
        named = heads.select("g", F.col("id").alias("comp"), F.row_number().over(place.orderBy("level")).alias("n")).join(slots, ["g", "n"]).select("comp", "rank")
        found = found.unionByName(comp.join(named, "comp").select("id", "comp", "rank"))
    return found


def apply(state: SccState, delta: Delta) -> tuple[SccState, DataFrame]:
    """(new state, change rows of (id, comp)) after a batch."""
    graph = deltas.apply_edges(state.graph, delta)
    inserts = cut(delta.inserts.distinct().join(state.graph.edges, ["src", "dst"], "left_anti"), "scc-inserts")
    deletes = cut(delta.deletes.distinct().join(state.graph.edges, ["src", "dst"], "left_semi"), "scc-deletes")
    edges = cut(graph.edges, "edges")
    graph = Graph(graph.vertices, edges)

    # New nodes stand above all as long as only their own edges out are known, below all else.
    fresh = _all_nodes(graph).join(state.comp.select("id"), "id", "left_anti")
    fresh, n_fresh = cut_counted(fresh, "scc-fresh")
    comp0, rank0 = state.comp, state.q_rank
    if n_fresh:
        top, low = rank0.agg(F.max("rank"), F.min("rank")).first()
        top, low = top or 0, low or 0
        ins = inserts.select(F.col("dst").alias("id")).distinct().withColumn("is_head", F.lit(True))
        place = F.col("n") * RANK_STEP
        rows = numbered(fresh, ["id"], "n", "scc-fresh").join(ins, "id", "left").select("id", F.when(F.col("is_head"), low - place).otherwise(top + place).cast("bigint").alias("rank"))
        rank0 = rank0.unionByName(rows.withColumnRenamed("id", "comp"))
        comp0 = comp0.unionByName(fresh.select("id", F.col("id").alias("comp")))

    # Inside old components: insertions are in place already, deletions may split.
    lost = classify(comp0, deletes)
    torn = lost.where("csrc = cdst")
    hit = breaks(state.cert, torn.select("src", "dst")) if state.cert is not None else torn.select(F.col("csrc").alias("comp")).distinct()
    hit, n_hit = cut_counted(hit, "scc-hit")
    comp1, rank1, split_ids = comp0, rank0, None
    if n_hit:
        again = cut(split_components(SccState(graph, comp0, state.q_edge, rank0), hit, edges), "scc-split")
        fell = again.groupBy("old").agg(F.count_distinct("comp").alias("parts")).where("parts > 1").select("old")
        fell, n_fell = cut_counted(fell, "scc-fell")
        if n_fell:
            parts = again.join(fell, "old")
            split_ids = parts.select("id", "comp", "old")
            comp1 = comp0.join(parts.select("id"), "id", "left_anti").unionByName(parts.select("id", "comp"))
            # Parts share the slot below their old rank: every other component ranks strictly above or below it.
            heads = parts.where("id = comp").select("old", "comp", F.row_number().over(Window.partitionBy("old").orderBy("pos")).alias("place"))
            heads = heads.join(rank0.select(F.col("comp").alias("old"), "rank"), "old")
            rank1, broken = _squeezed(rank0.join(fell.select(F.col("old").alias("comp")), "comp", "left_anti"), heads)
            if broken:
                rank1 = None
    comp1 = cut(comp1, "scc-comp") if n_hit or n_fresh else comp1

    # Counters of the contracted graph.
    change = classify(comp0, inserts).where("csrc <> cdst").select("csrc", "cdst", F.lit(1).alias("d")).unionByName(
        lost.where("csrc <> cdst").select("csrc", "cdst", F.lit(-1).alias("d"))
    )
    moved = change.groupBy("csrc", "cdst").agg(F.sum("d").alias("d"))
    q1 = state.q_edge.join(moved, ["csrc", "cdst"], "full_outer").select("csrc", "cdst", (F.coalesce("cnt", F.lit(0)) + F.coalesce("d", F.lit(0))).alias("cnt")).where("cnt > 0")
    if split_ids is not None:
        q1 = _recount(q1, edges, comp1, split_ids).select("csrc", "cdst", "cnt")
    q1 = cut(q1.select("csrc", "cdst", F.col("cnt").cast("bigint").alias("cnt")), "q-edge")
    if rank1 is None:
        rank1 = ranks(comp1, _acyclic_part(q1))
    rank1 = cut(rank1, "q-rank")

    # Between components: windows of ranks around edges in the wrong order.
    wrong = q1.join(rank1.select(F.col("comp").alias("csrc"), F.col("rank").alias("rs")), "csrc").join(rank1.select(F.col("comp").alias("cdst"), F.col("rank").alias("rd")), "cdst").where("rs < rd")
    windows, n_windows = cut_counted(merge_intervals(wrong.select(F.col("rs").alias("lo"), F.col("rd").alias("hi"))), "scc-windows")
    comp2, q2, rank2, n_moved, rename = comp1, q1, rank1, 0, None
    if n_windows:
        area = cut(in_windows(rank1, windows).select(F.col("w").alias("g"), F.col("comp").alias("id"), "rank"), "scc-area")
        inside = q1.join(area.select(F.col("id").alias("csrc"), F.col("g").alias("ga")), "csrc").join(area.select(F.col("id").alias("cdst"), F.col("g").alias("gb")), "cdst").where("ga = gb")
        inside = cut(inside.select(F.col("ga").alias("g"), F.col("csrc").alias("src"), F.col("cdst").alias("dst")), "scc-inside")
        moved, n_moved = cut_counted(_reordered(area, inside), "scc-moved")
        # Affected components take each other's slots; what merging leaves over retires.
        rank2 = rank1.join(moved.select(F.col("id").alias("comp")), "comp", "left_anti").unionByName(moved.where("id = comp").select("comp", "rank"))
        rank2 = cut(rank2, "q-rank")
        rename = moved.where("id <> comp").select(F.col("id").alias("was"), F.col("comp").alias("now"))
        rename, n_rename = cut_counted(rename, "scc-rename")
        if n_rename:
            new = comp1.join(rename, F.col("comp") == F.col("was"), "left").select("id", F.coalesce("now", "comp").alias("comp"))
            comp2 = cut(new, "scc-comp")
            a = rename.select(F.col("was").alias("csrc"), F.col("now").alias("na"))
            b = rename.select(F.col("was").alias("cdst"), F.col("now").alias("nb"))
            q2 = q1.join(a, "csrc", "left").join(b, "cdst", "left").select(F.coalesce("na", "csrc").alias("csrc"), F.coalesce("nb", "cdst").alias("cdst"), "cnt")
            q2 = cut(q2.where("csrc <> cdst").groupBy("csrc", "cdst").agg(F.sum("cnt").alias("cnt")), "q-edge")
        else:
            rename = None
    cert = _recertified(state.cert, comp0, comp1, comp2, hit, rename, edges) if state.cert is not None else None
    after = SccState(graph, comp2, q2, rank2, {"windows": n_windows, "searched": n_hit, "ranked": n_moved}, cert)
    return after, _moves(state.comp, comp2)


def _recertified(cert: DataFrame, comp0: DataFrame, comp1: DataFrame, comp2: DataFrame, hit: DataFrame, rename: DataFrame | None, edges: DataFrame) -> DataFrame:
    """Certificates after a batch: new ones for the components that were searched again or merged."""
    ids = comp0.join(hit, "comp", "left_semi").select("id")
    if rename is not None:
        names = rename.select(F.col("was").alias("comp")).union(rename.select("now")).distinct()
        ids = ids.union(comp1.join(names, "comp", "left_semi").select("id")).distinct()
    ids, n = cut_counted(ids, "cert-ids")
    if not n:
        return cert
    again = certificates(comp2.join(ids, "id", "left_semi"), edges)
    return cut(cert.join(ids, "id", "left_anti").select(*again.columns).unionByName(again), "cert")


def _moves(old: DataFrame, new: DataFrame) -> DataFrame:
    """Change rows of (id, comp), by one join on id."""
    both = old.select("id", F.col("comp").alias("was")).join(new.select("id", F.col("comp").alias("now")), "id", "full_outer").where(~F.col("was").eqNullSafe(F.col("now")))
    kind = F.when(F.col("was").isNull(), "add").when(F.col("now").isNull(), "remove").otherwise("replace")
    gone = both.where("was IS NOT NULL").select("id", F.col("was").alias("comp"), F.lit("-").alias("op"), kind.alias("kind"))
    came = both.where("now IS NOT NULL").select("id", F.col("now").alias("comp"), F.lit("+").alias("op"), kind.alias("kind"))
    return cut(gone.unionByName(came), "scc-delta")


def component_changes(before: SccState, after: SccState) -> DataFrame:
    """(comp, size, op): components removed and added, as sets of members."""
    return cut(_sets_changed(before.comp, after.comp), "scc-sets")


def _sets_changed(old: DataFrame, new: DataFrame) -> DataFrame:
    moved = _moves(old, new)
    gone = moved.where("op = '-'").select("comp").distinct()
    came = moved.where("op = '+'").select("comp").distinct()
    # A component named as before may have lost or won members; then it is both removed and added.
    touched = gone.union(came).distinct()

    def sized(side: DataFrame, op: str) -> DataFrame:
        kept = side.join(touched, "comp", "left_semi")
        return kept.groupBy("comp").agg(F.count(F.lit(1)).alias("size"), F.sum(F.pmod(F.xxhash64("id"), F.lit(1 << 40))).alias("h")).withColumn("op", F.lit(op))

    a, b = sized(old, "-"), sized(new, "+")
    same = a.select("comp", "size", "h").intersect(b.select("comp", "size", "h"))
    return a.unionByName(b).join(same, ["comp", "size", "h"], "left_anti").select("comp", "size", "op")


def _squeezed(others: DataFrame, heads: DataFrame) -> tuple[DataFrame, bool]:
    """Ranks for the parts of split components, between the old rank and the next lower one.

    Returns (ranks, True if a gap is too small for its parts).
    """
    every = others.select("rank").union(heads.select("rank")).distinct()
    lower = previous(every, "rank", "below", "scc-below")
    per = heads.groupBy("old").agg(F.max("place").alias("parts"))
    wide = heads.join(per, "old").join(lower, "rank", "left")
    room = F.coalesce(F.col("rank") - F.col("below"), F.lit(RANK_STEP))
    step = F.floor(room / F.col("parts"))
    placed = wide.select("comp", (F.col("rank") - (F.col("parts") - F.col("place")) * step).cast("bigint").alias("rank"), step.alias("step"))
    placed = cut(placed, "scc-squeezed")
    return others.unionByName(placed.select("comp", "rank")), not placed.where("step < 1").isEmpty()


def _recount(q: DataFrame, edges: DataFrame, comp: DataFrame, split_ids: DataFrame) -> DataFrame:
    """Counters after splits: rows of old components go, edges at their members are counted anew."""
    old = split_ids.select("old").distinct()
    kept = q.join(old.select(F.col("old").alias("csrc")), "csrc", "left_anti").join(old.select(F.col("old").alias("cdst")), "cdst", "left_anti")
    ids = split_ids.select("id")
    out_of = edges.join(ids.select(F.col("id").alias("src")), "src", "left_semi")
    into = edges.join(ids.select(F.col("id").alias("dst")), "dst", "left_semi")
    return kept.unionByName(quotient(out_of.unionByName(into).distinct(), comp))


def _acyclic_part(q: DataFrame) -> DataFrame:
    """Edges to rank by when ranks start over; the others are then put right as wrong-order insertions."""
    return q.where("csrc > cdst")


def in_windows(q_rank: DataFrame, windows: DataFrame) -> DataFrame:
    """(comp, rank, w): components whose rank lies in a window; windows are disjoint, so the last
    start at or below a rank decides, found by a range join on ranks cut into buckets."""
    from graphkeep.operators.joins import range_join

    spans = windows.withColumn("w", F.col("lo"))
    return range_join(q_rank, spans, "rank", "lo", "hi").select("comp", "rank", "w")


def affected_area(state: SccState, tail: int, head: int) -> DataFrame:
    """(comp, side) that the two-sided search of one wrong-order insertion tail -> head visits: forward
    from head over ranks above the tail's, backward from tail over ranks below the head's."""
    r = {x.id: (x.comp, x.rank) for x in state.comp.where(F.col("id").isin(tail, head)).join(state.q_rank, "comp").collect()}
    (ct, rt), (ch, rh) = r[tail], r[head]
    spark = state.graph.spark
    if rt >= rh:
        return spark.createDataFrame([], "comp long, side string")
    fence = state.q_rank.where(F.col("rank").between(rt, rh)).select("comp")
    q = state.q_edge.join(fence.withColumnRenamed("comp", "csrc"), "csrc", "left_semi").join(fence.withColumnRenamed("comp", "cdst"), "cdst", "left_semi")
    q = cut(q.select("csrc", "cdst"), "scc-fence")
    found = []
    for side, start, a, b in (("forward", ch, "csrc", "cdst"), ("backward", ct, "cdst", "csrc")):
        seen = [cut(spark.createDataFrame([(start,)], "comp long"), "scc-front")]
        n = 1
        while n:
            step = q.join(seen[-1], F.col(a) == F.col("comp")).select(F.col(b).alias("comp")).distinct()
            wave, n = cut_counted(step.join(union_all(seen), "comp", "left_anti"), "scc-front")
            seen.append(wave)
        found.append(union_all(seen).withColumn("side", F.lit(side)))
    return union_all(found)


def insert(state: SccState, src: int, dst: int, labels: dict[int, str] | None = None) -> tuple[SccState, DataFrame]:
    """One insertion: within a component and in rank order only counters change."""
    return apply(state, delta_of(state.graph.spark, inserts=[(src, dst)], new_vertices=list((labels or {}).items())))


def delete(state: SccState, src: int, dst: int) -> tuple[SccState, DataFrame]:
    return apply(state, delta_of(state.graph.spark, deletes=[(src, dst)]))


def delete_is_noop(dfs_edge: DataFrame, src: int, dst: int) -> bool:
    """Deleting an edge to a descendant reached otherwise never splits a component."""
    return not dfs_edge.where((F.col("src") == src) & (F.col("dst") == dst) & (F.col("kind") == "reverse_frond")).isEmpty()


def apply_sequential(state: SccState, updates: list[tuple[str, int, int]], labels: dict[int, str] | None = None) -> tuple[SccState, DataFrame]:
    first, labels = state, labels or {}
    for op, src, dst in updates:
        if op == "+":
            state, _ = insert(state, src, dst, {v: labels[v] for v in (src, dst) if v in labels})
        else:
            state, _ = delete(state, src, dst)
    return state, _moves(first.comp, state.comp)


def refresh_dfs(state: SccState, comps: DataFrame) -> DataFrame:
    """(comp, id, num, lowlink, parent) of the given components, each searched and numbered alone."""
    members = state.comp.join(comps.select("comp").distinct(), "comp", "left_semi")
    inside = classify(members, state.graph.edges).where("csrc = cdst").select(F.col("csrc").alias("g"), "src", "dst")
    _fits(inside, members.select(F.col("comp").alias("g"), "id"), "g", "a sequential search")

    def run(keys: tuple, e: pd.DataFrame, v: pd.DataFrame) -> pd.DataFrame:
        found, _, _ = search(v["id"].tolist(), list(zip(e["src"].tolist(), e["dst"].tolist())))
        rows = [(keys[0], i, n, low, p) for i, (_, n, low, p) in found.items()]
        return pd.DataFrame(rows, columns=["comp", "id", "num", "lowlink", "parent"]).astype("Int64")

    nodes = members.select(F.col("comp").alias("g"), "id")
    return inside.groupBy("g").cogroup(nodes.groupBy("g")).applyInPandas(run, "comp long, id long, num long, lowlink long, parent long")


def rank_violations(state: SccState) -> DataFrame:
    """Edges of the contracted graph along which the rank doesn't fall; empty if all is well."""
    a = state.q_rank.select(F.col("comp").alias("csrc"), F.col("rank").alias("rs"))
    b = state.q_rank.select(F.col("comp").alias("cdst"), F.col("rank").alias("rd"))
    return state.q_edge.join(a, "csrc").join(b, "cdst").where("rs <= rd").select("csrc", "cdst", "rs", "rd")


def check(state: SccState) -> DataFrame:
    """(what, a, b) for every broken invariant: components, counters, ranks."""
    want = batch(state.graph)
    pieces = [
        state.comp.exceptAll(want.comp).select(F.lit("comp extra").alias("what"), F.col("id").alias("a"), F.col("comp").alias("b")),
        want.comp.exceptAll(state.comp).select(F.lit("comp missing").alias("what"), F.col("id").alias("a"), F.col("comp").alias("b")),
        state.q_edge.exceptAll(want.q_edge).select(F.lit("counter").alias("what"), F.col("csrc").alias("a"), F.col("cdst").alias("b")),
        want.q_edge.exceptAll(state.q_edge).select(F.lit("counter").alias("what"), F.col("csrc").alias("a"), F.col("cdst").alias("b")),
        rank_violations(state).select(F.lit("rank").alias("what"), F.col("csrc").alias("a"), F.col("cdst").alias("b")),
    ]
    return union_all(pieces)
