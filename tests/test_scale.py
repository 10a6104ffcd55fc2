"""What keeps plans within bounds: orders without one task, kernels of a checked size, certificates, restarts."""

import random
from types import SimpleNamespace

import pytest
from pyspark.sql import functions as F

from graphkeep.functions.pattern import pattern
from graphkeep.model import Graph, delta_of, edges_of, vertices_of
from graphkeep.operators import iso, kws, lowlink, rpq, scc
from graphkeep.plans import iterate, order
from graphkeep.sources import synthetic, update_log
from graphkeep.streaming import maintain as streaming


def unions(spans):
    out = []
    for lo, hi in sorted(spans):
        if out and lo <= out[-1][1]:
            out[-1][1] = max(out[-1][1], hi)
        else:
            out.append([lo, hi])
    return [tuple(x) for x in out]


@pytest.mark.parametrize("rows", [10_000, 5])
def test_orders(spark, listed, monkeypatch, rows):
    monkeypatch.setattr(order, "LOCAL_ROWS", rows)
    monkeypatch.setattr(iterate, "LOCAL_ROWS", rows)
    rnd = random.Random(4)
    values = rnd.sample(range(10_000), 300)
    df = spark.createDataFrame([(x, x % 7) for x in values], "x long, g long")
    want = {x: i for i, x in enumerate(sorted(values, key=lambda x: (x % 7, x)), 1)}
    assert {r.x: r.n for r in order.numbered(df, ["g", "x"], "n").collect()} == want
    below = dict(zip(sorted(values)[1:], sorted(values)))
    assert {r.x: r.b for r in order.previous(df.select("x"), "x", "b").collect()} == {x: below.get(x) for x in values}
    spans = [(x, x + rnd.choice((0, 3, 40, 400 if x % 50 == 0 else 1))) for x in values] + [(5, 5), (5, 5)]
    assert sorted(listed(order.merge_intervals(spark.createDataFrame(spans, "lo long, hi long")))) == unions(spans)
    assert listed(order.merge_intervals(spark.createDataFrame([], "lo long, hi long"))) == []


def random_graph(seed, n=12, m=22):
    rnd = random.Random(seed)
    pairs = [(a, b) for a in range(n) for b in range(n) if a != b]
    edges = rnd.sample(pairs, m)
    return [(i, rnd.choice("ab")) for i in range(n)], edges, rnd.sample([e for e in pairs if e not in edges], 4), rnd.sample(edges, 4)


def test_two_sided_search_keeps_ranks_falling():
    rnd = random.Random(3)
    for _ in range(300):
        n = rnd.randint(2, 9)
        rank = dict(enumerate(rnd.sample(range(100), n)))
        edges = list({(a, b) for a, b in ((rnd.randrange(n), rnd.randrange(n)) for _ in range(2 * n)) if a != b and (rank[a] > rank[b] or rnd.random() < 0.2)})
        moved = scc.two_sided(rank, edges)
        comp = {v: v for v in rank} | {v: c for v, c, _ in moved}
        new = rank | {v: r for v, c, r in moved}
        found, _, _ = lowlink.search(list(rank), edges)
        assert {v: c for v, (c, *_) in found.items()} == comp
        heads = {v: new[v] for v in rank if comp[v] == v}
        assert len(set(heads.values())) == len(heads)
        assert all(heads[comp[a]] > heads[comp[b]] for a, b in edges if comp[a] != comp[b])


@pytest.mark.parametrize("rows", [4_000_000, 8])
def test_components_with_certificates_and_without_kernels(spark, listed, monkeypatch, rows):
    monkeypatch.setattr(scc, "KERNEL_ROWS", rows)
    labels, edges, ins, dele = random_graph(11)
    g = Graph(vertices_of(spark, labels), edges_of(spark, edges))
    before = scc.batch(g, certify=True)
    after, _ = scc.apply(before, delta_of(spark, ins, dele))
    found, _, _ = lowlink.search([i for i, _ in labels], [e for e in edges if e not in dele] + ins)
    assert dict(listed(after.comp)) == {v: c for v, (c, *_) in found.items()}
    assert listed(scc.rank_violations(after)) == []
    assert all(r.members == r.out_tree == r.in_tree for r in scc.certified(after).collect())
    if rows < 100:
        with pytest.raises(ValueError):
            scc.lowlink(g)
        with pytest.raises(ValueError):
            scc.batch(g, "kernel")


def test_certificates_accept_what_breaks_no_tree(spark):
    g = Graph(vertices_of(spark, [(i, "x") for i in range(4)]), edges_of(spark, [(0, 1), (1, 2), (2, 3), (3, 0), (1, 3)]))
    state = scc.batch(g, certify=True)
    free = [e for e in [(0, 1), (1, 2), (2, 3), (3, 0), (1, 3)] if scc.breaks(state.cert, edges_of(spark, [e])).isEmpty()]
    assert free == [(2, 3)] or free == [(1, 3)] or free == []
    for e in free:
        assert scc.delete(state, *e)[0].stats["searched"] == 0


def test_loops_end_where_the_answer_does(spark, listed):
    chain = synthetic.adversarial(spark, "chain", 24)
    first = chain.vertices.agg(F.min("id")).first()[0]
    label = chain.vertices.first().label
    sources = spark.createDataFrame([(first,)], "u long")
    assert rpq.batch(chain, f"{label}.{label}*", sources).answers().count() == 24


def test_no_local_folder_on_a_cluster():
    context = SimpleNamespace(master="spark://host:7077", _jsc=SimpleNamespace(sc=lambda: SimpleNamespace(getCheckpointDir=lambda: SimpleNamespace(isDefined=lambda: False))))
    session = SimpleNamespace(conf=SimpleNamespace(get=lambda key, default: default), sparkContext=context)
    for master in ("spark://host:7077", "local-cluster[3,2,1024]"):
        context.master = master
        with pytest.raises(RuntimeError):
            iterate.shared_dir(session)


def test_a_restarted_stream_goes_on(spark, listed, tmp_path):
    g = Graph(vertices_of(spark, [(1, "a"), (2, "b"), (3, "c")]), edges_of(spark, [(1, 2)]))
    q = kws.KeywordQuery(("a", "b"), 2)
    log = lambda rows: spark.createDataFrame(rows, update_log.SCHEMA)
    first = streaming.Maintainer(kws.batch(g, q), streaming.state_store(spark, f"{tmp_path}/s", kws.batch(g, q), 4), "incremental")
    first.apply_batch(log([(1, "+", 2, 3, None, None), (2, "+", 3, 1, None, None)]), 0)
    first.apply_batch(log([(3, "-", 1, 2, None, None), (4, "+", 3, 4, None, "b")]), 1)
    again = streaming.Maintainer(kws.batch(g, q), streaming.state_store(spark, f"{tmp_path}/s", kws.batch(g, q), 4), "incremental")
    assert again.seen == 1
    again.apply_batch(log([(3, "-", 1, 2, None, None)]), 1)
    again.apply_batch(log([(5, "+", 1, 2, None, None)]), 2)
    assert listed(again.state.graph.edges) == [(1, 2), (2, 3), (3, 1), (3, 4)]
    assert listed(kws.check(again.state)) == [] and [b for b, _ in again.changes] == [2]


def test_labels_from_a_static_table(spark):
    log = spark.createDataFrame([(1, "+", 1, 2, None, "x"), (2, "+", 9, 1, None, None)], update_log.SCHEMA)
    got = streaming.with_labels(log, vertices_of(spark, [(1, "a"), (2, "b")])).orderBy("seq").collect()
    assert [(r.src_label, r.dst_label) for r in got] == [("a", "x"), (None, "a")]


def test_induced_patterns_are_maintained(spark, listed):
    p = pattern({"x": "a", "y": None, "z": None}, [("x", "y"), ("y", "z")])
    for seed in (2, 5):
        labels, edges, ins, dele = random_graph(seed)
        g = Graph(vertices_of(spark, labels), edges_of(spark, edges))
        before = iso.batch(g, p, induced=True)
        after, change = iso.apply(before, delta_of(spark, ins, dele))
        now = {e for e in edges if e not in dele} | set(ins)
        kind, want = dict(labels), set()
        for x, y in now:
            for y2, z in now:
                if y2 == y and len({x, y, z}) == 3 and kind[x] == "a" and not {(y, x), (z, y), (x, z), (z, x)} & now:
                    want.add((x, y, z))
        assert {(r.x, r.y, r.z) for r in after.answers().collect()} == want
        old = {r.match_key for r in before.answers().collect()}
        rows = change.collect()
        assert (old - {r.match_key for r in rows if r.op == "-"}) | {r.match_key for r in rows if r.op == "+"} == {r.match_key for r in after.answers().collect()}


@pytest.mark.parametrize("owner", [None, "{} div 100", "{} div 3"])
def test_low_links_of_groups_are_those_of_one_search(spark, listed, monkeypatch, owner):
    """Graphs side by side that together don't fit a task; the last owner is left by edges."""
    edges = [(a + 100 * i, b + 100 * i) for i in range(4) for a, b in random_graph(i)[1]]
    labels = [(v + 100 * i, "a") for i in range(4) for v in range(12)]
    monkeypatch.setattr(scc, "KERNEL_ROWS", 60)
    monkeypatch.setattr(scc, "CALL_ROWS", 50)
    node, edge = scc.lowlink(Graph(vertices_of(spark, labels), edges_of(spark, edges)), owner=owner)
    found, kinds, _ = lowlink.search([v for v, _ in labels], edges)
    assert {r.id: (r.comp, r.num, r.lowlink, r.parent) for r in node.collect()} == found
    assert listed(edge) == sorted(kinds, key=str)
