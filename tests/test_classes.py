"""The four query classes on the hand-made fixture and on random graphs, against batch runs."""

import random

import pytest

from graphkeep import delta as deltas
from graphkeep.functions.pattern import pattern
from graphkeep.model import Delta, Graph, delta_of, edges_of, vertices_of
from graphkeep.operators import iso, kws, rpq, scc, scc_dynamic, ssrp

LABELS = {1: "red", 2: "blue", 3: "green", 4: "red", 5: "blue", 6: "green", 7: "gold", 8: "gold", 9: "blue"}
EDGES = [(1, 2), (2, 3), (3, 1), (3, 4), (4, 5), (5, 6), (6, 4), (6, 7), (2, 7), (9, 8), (5, 9)]
INS, DEL = [(7, 3), (1, 6), (9, 7)], [(2, 3), (5, 6)]
REGEX = "red.(blue.green.red)*.blue"
KQ = kws.KeywordQuery(("red", "gold"), 2)
TRIANGLE = pattern({"a": "red", "b": "blue", "c": "green"}, [("a", "b"), ("b", "c"), ("c", "a")])
PATH = pattern({"a": "blue", "b": "gold", "c": "green"}, [("a", "b"), ("b", "c")])


@pytest.fixture(scope="module")
def graph(spark):
    return Graph(vertices_of(spark, list(LABELS.items())), edges_of(spark, EDGES))


@pytest.mark.parametrize(
    "ins, dele, roots",
    [
        ([], [], {(1, 2), (2, 3), (5, 4), (6, 2)}),
        (INS, [], {(1, 2), (2, 3), (5, 4), (6, 2), (7, 2)}),
        ([], DEL, {(1, 2), (6, 2)}),
        (INS, DEL, {(1, 2), (6, 2), (7, 2)}),
    ],
)
def test_kws_fixture(spark, graph, listed, ins, dele, roots):
    before = kws.batch(graph, KQ)
    after, change = kws.apply(before, delta_of(spark, ins, dele))
    assert set(listed(after.answers())) == roots
    assert listed(kws.check(after)) == []
    assert listed(deltas.apply(before.answers(), change, ["root"])) == listed(after.answers())


def test_kws_paths_and_trees(spark, graph, listed):
    s = kws.batch(graph, KQ)
    assert (5, "gold", 2, 6) in listed(s.paths()) and (5, "red", 2, 6) in listed(s.paths())
    ways = {(r.root, r.kw): list(r.path) for r in kws.matches(s).collect()}
    assert ways[1, "gold"] == [1, 2, 7] and ways[2, "red"] == [2, 3, 1] and ways[1, "red"] == [1]
    assert all(r.is_tree for r in kws.trees(s).collect())
    assert listed(kws.at_bound(kws.raise_bound(s, 4), 2).kdist) == listed(s.kdist)
    assert listed(kws.raise_bound(s, 4).kdist) == listed(kws.batch(graph, kws.KeywordQuery(("red", "gold"), 4)).kdist)


def test_kws_edge_cases(spark, graph, listed):
    assert listed(kws.batch(graph, kws.KeywordQuery(("red", "none"), 2)).answers()) == []
    assert kws.KeywordQuery(("red", "red"), 1).keywords == ("red",)
    s = kws.batch(graph, KQ)
    s2, change = kws.apply(s, delta_of(spark, [(8, 10), (1, 1), (1, 2)], [(1, 9)], [(10, "red")]))
    assert (8, 1) in listed(s2.answers()) and listed(kws.check(s2)) == []
    empty = Graph(graph.vertices.limit(0), graph.edges.limit(0))
    assert listed(kws.batch(empty, KQ).answers()) == []


@pytest.mark.parametrize(
    "ins, dele, pairs, marks",
    [
        ([], [], [(1, 2), (1, 5), (4, 5)], 12),
        (INS, [], [(1, 2), (1, 5), (4, 5)], 12),
        ([], DEL, [(1, 2), (4, 5)], 6),
        (INS, DEL, [(1, 2), (4, 5)], 6),
    ],
)
def test_rpq_fixture(spark, graph, listed, ins, dele, pairs, marks):
    before = rpq.batch(graph, REGEX)
    after, change = rpq.apply(before, delta_of(spark, ins, dele))
    assert listed(after.answers()) == pairs and after.pmark.count() == marks
    assert listed(rpq.check(after)) == []
    assert listed(deltas.apply(before.answers(), change, ["u", "v"])) == listed(after.answers())


def test_rpq_fragment(spark, listed):
    """Distances before and after one deletion and one insertion; states 0 -c-> 1 -b-> 2 -a-> 1, 1 -c-> 1 and accepting."""
    name = {"a1": 1, "a2": 2, "b2": 3, "b3": 4, "c1": 5, "c2": 6}
    g = Graph(
        vertices_of(spark, [(i, n[0]) for n, i in name.items()]),
        edges_of(spark, [(name[a], name[b]) for a, b in [("c1", "c2"), ("c2", "b2"), ("c2", "b3"), ("b3", "a2"), ("a2", "c2"), ("a1", "c1")]]),
    )
    before = rpq.batch(g, "c.(b.a+c)*.c")
    assert listed(before.answers()) == [(5, 6), (6, 6)]
    after, _ = rpq.apply(before, delta_of(spark, [(name["b2"], name["a1"])], [(name["c2"], name["b3"])]))
    assert listed(after.answers()) == [(5, 5), (5, 6), (6, 5), (6, 6)]
    dist = {(r.v, r.u): r.dist for r in after.distances().collect()}
    assert dist[6, 6] == 5 and dist[5, 6] == 4 and dist[5, 5] == 5


def test_rpq_nullable_and_unknown(spark, graph, listed):
    assert listed(rpq.batch(graph, "red*").answers()) == [(1, 1), (4, 4)]
    assert listed(rpq.batch(graph, "ε").answers()) == []
    assert listed(rpq.batch(graph, "pink").answers()) == []


NINE = [(i, i) for i in range(1, 10)]


@pytest.mark.parametrize(
    "ins, dele, comp",
    [
        ([], [], [(1, 1), (2, 1), (3, 1), (4, 4), (5, 4), (6, 4), (7, 7), (8, 8), (9, 9)]),
        (INS, [], [(1, 1), (2, 1), (3, 1), (4, 1), (5, 1), (6, 1), (7, 1), (8, 8), (9, 1)]),
        ([], DEL, NINE),
        (INS, DEL, [(1, 1), (2, 1), (3, 1), (4, 1), (5, 1), (6, 1), (7, 1), (8, 8), (9, 1)]),
    ],
)
def test_scc_fixture(spark, graph, listed, ins, dele, comp):
    d = delta_of(spark, ins, dele)
    before = scc.batch(graph)
    after, change = scc.apply(before, d)
    assert listed(after.answers()) == comp and listed(scc.check(after)) == []
    assert listed(deltas.apply(before.answers(), change, ["id"])) == comp
    assert listed(scc_dynamic.apply(before, d)[0].answers()) == comp


def test_scc_engines_and_new_nodes(spark, graph, listed):
    want = listed(scc.batch(graph).answers())
    assert listed(scc.batch(graph, "wcc").answers()) == want
    assert listed(scc.batch(graph, "superstep").answers()) == want
    after, _ = scc.apply(scc.batch(graph), delta_of(spark, [(7, 20), (20, 3), (21, 1)], [(5, 6)], [(20, "x"), (21, "y")]))
    assert listed(scc.check(after)) == []
    node, edge = scc.lowlink(graph, split=True)
    assert sorted(r.comp for r in node.where("num = lowlink").collect()) == [1, 4, 7, 8, 9]
    assert edge.count() == len(EDGES)


def test_iso_fixture(spark, graph, listed):
    keys = lambda df: sorted(r.match_key for r in df.collect())
    before = iso.batch(graph, TRIANGLE)
    assert keys(before.answers()) == ["1>2 2>3 3>1", "4>5 5>6 6>4"] == keys(iso.subgraphs(iso.backtrack(graph, TRIANGLE), TRIANGLE))
    after, change = iso.apply(before, delta_of(spark, INS, DEL))
    assert keys(after.answers()) == [] and listed(iso.check(after)) == []
    after, _ = iso.apply(iso.batch(graph, PATH), delta_of(spark, INS, DEL))
    assert keys(after.answers()) == ["2>7 7>3", "7>3 9>7"]
    assert sorted(iso.edge_index(before).columns) == ["dst", "match_key", "src"]


def test_iso_symmetric_and_disconnected(spark, listed):
    g = Graph(vertices_of(spark, [(1, "x"), (2, "x")]), edges_of(spark, [(1, 2), (2, 1), (1, 1)]))
    p = pattern({"a": "x", "b": "x"}, [("a", "b"), ("b", "a")])
    assert p.diameter() == 1 and len(p.automorphisms()) == 2
    s = iso.batch(g, p)
    assert s.maps.count() == 2 and s.answers().count() == 1
    assert iso.batch(g, pattern({"a": "x"}, [("a", "a")])).maps.count() == 1
    with pytest.raises(ValueError):
        pattern({"a": None, "b": None}, [("a", "a")])


def _random_case(seed, n=9, m=16, new=True):
    rnd = random.Random(seed)
    labels = [(i, rnd.choice("abc")) for i in range(n)]
    pairs = [(a, b) for a in range(n) for b in range(n) if a != b]
    edges = rnd.sample(pairs, m)
    ins = rnd.sample([e for e in pairs if e not in edges], 4)
    dele = rnd.sample(edges, 4)
    fresh = [(n, "a"), (n + 1, "b")] if new else []
    return labels, edges, ins + ([(0, n), (n, 1), (n + 1, 2)] if new else []), dele, fresh


@pytest.mark.parametrize("seed", range(3))
def test_batches_equal_recomputation(spark, listed, seed):
    labels, edges, ins, dele, fresh = _random_case(seed)
    g, d = Graph(vertices_of(spark, labels), edges_of(spark, edges)), delta_of(spark, ins, dele, fresh)
    assert listed(kws.check(kws.apply(kws.batch(g, kws.KeywordQuery(("a", "b"), 3)), d)[0])) == []
    assert listed(rpq.check(rpq.apply(rpq.batch(g, "a.(b+c)*.a"), d)[0])) == []
    assert listed(scc.check(scc.apply(scc.batch(g), d)[0])) == []
    p = pattern({"x": "a", "y": None, "z": None}, [("x", "y"), ("y", "z")])
    assert listed(iso.check(iso.apply(iso.batch(g, p), d)[0])) == []


def test_inverse_restores_the_state(spark, listed):
    labels, edges, ins, dele, _ = _random_case(7, new=False)
    g, d = Graph(vertices_of(spark, labels), edges_of(spark, edges)), delta_of(spark, ins, dele)
    for module, state in ((kws, kws.batch(g, kws.KeywordQuery(("a", "b"), 3))), (rpq, rpq.batch(g, "a.(b+c)*.a"))):
        there, _ = module.apply(state, d)
        back, _ = module.apply(there, d.inverse())
        name = next(iter(state.aux()))
        assert listed(back.aux()[name].select(*state.aux()[name].columns)) == listed(state.aux()[name])


def test_sequence_equals_batch(spark, listed):
    labels, edges, ins, dele, _ = _random_case(5, new=False)
    g = Graph(vertices_of(spark, labels), edges_of(spark, edges))
    d = delta_of(spark, ins[:2], dele[:2])
    steps = [("+", *e) for e in ins[:2]] + [("-", *e) for e in dele[:2]]
    s = scc.batch(g)
    assert listed(scc.apply_sequential(s, steps)[0].answers()) == listed(scc.apply(s, d)[0].answers())
    k = kws.batch(g, kws.KeywordQuery(("a", "b"), 2))
    assert listed(kws.apply_sequential(k, steps)[0].answers()) == listed(kws.apply(k, d)[0].answers())


def test_ssrp(spark, graph, listed):
    s = ssrp.batch(graph, 5)
    assert [r[0] for r in listed(ssrp.reached(s))] == [4, 5, 6, 7, 8, 9]
    s2, _ = ssrp.apply(s, Delta(edges_of(spark, [(9, 7)]), edges_of(spark, [(5, 6)]), vertices_of(spark, [])))
    assert [r[0] for r in listed(ssrp.reached(s2))] == [5, 7, 8, 9]
