"""Resident engines against themselves from scratch, on many random batches, and against Spark."""

import random

import pytest

from graphkeep.functions.pattern import pattern
from graphkeep.model import Graph, delta_of, edges_of, vertices_of
from graphkeep.operators import kws, resident, rpq, scc

KQ = kws.KeywordQuery(("a", "b"), 3)
SQUARE = pattern({"x": "a", "y": None, "z": None}, [("x", "y"), ("y", "z"), ("z", "y")])
MAKE = {
    "kws": lambda v, e: resident.Kws(v, e, KQ),
    "rpq": lambda v, e: resident.Rpq(v, e, "a.(b.a+c)*.b"),
    "scc": lambda v, e: resident.Scc(v, e),
    "iso": lambda v, e: resident.Iso(v, e, SQUARE),
}


def case(seed, n=10, m=18):
    rnd = random.Random(seed)
    labels = {i: rnd.choice("abc") for i in range(n)}
    pairs = [(a, b) for a in range(n) for b in range(n)]
    return rnd, labels, pairs, rnd.sample(pairs, m)


def rows(answers):
    flat = lambda v: v if isinstance(v, tuple) else (v,)
    if isinstance(answers, dict):
        return {(*flat(v), k) if isinstance(k, str) else (k, v) for k, v in answers.items()}
    return {tuple(x) for x in answers}


@pytest.mark.parametrize("name", MAKE)
def test_many_batches(name):
    for seed in range(150):
        rnd, labels, pairs, edges = case(seed)
        engine, edges = MAKE[name](labels, edges), set(edges)
        for step in range(4):
            ins, dele = rnd.sample(pairs, 4), rnd.sample(sorted(edges), min(4, len(edges)))
            dele = [e for e in dele if e not in ins]
            new = {}
            if step == 2:
                v = len(labels)
                new, ins = {v: "a", v + 1: "b"}, [*ins, (0, v), (v, 1), (v + 1, v)]
            old = rows(engine.answers())
            change = engine.apply(ins, dele, new)
            labels, edges = labels | new, (edges - set(dele)) | set(ins)
            want = rows(MAKE[name](labels, edges).answers())
            assert rows(engine.answers()) == want, (seed, step)
            gone = {x[:-1] for x in change if x[-1] == "-"}
            came = {x[:-1] for x in change if x[-1] == "+"}
            assert (old - gone) | came == want and gone <= old and not came & (old - gone)
            if name == "scc":
                assert all(engine.rank[a] > engine.rank[b] for a, to in engine.links.items() for b in to)


def test_against_spark(spark, listed):
    _, labels, _, edges = case(3, 30, 70)
    g = Graph(vertices_of(spark, list(labels.items())), edges_of(spark, edges))
    v, e = resident.pull_graph(g)
    assert set(listed(kws.batch(g, KQ).answers())) == rows(resident.Kws(v, e, KQ).answers())
    assert set(listed(rpq.batch(g, "a.(b.a+c)*.b").answers())) == rows(resident.Rpq(v, e, "a.(b.a+c)*.b").answers())
    assert set(listed(scc.batch(g).answers())) == rows(resident.Scc(v, e).answers())
    assert resident.pull_delta(delta_of(spark, [(1, 2)], [], [(9, "x")])) == ([(1, 2)], [], {9: "x"})


def test_components_one_by_one():
    for seed in range(150):
        rnd, labels, pairs, edges = case(seed, 9, 20)
        engine, edges = resident.Scc(labels, edges), set(edges)
        for _ in range(25):
            e = rnd.choice(pairs)
            if e in edges:
                engine.apply([], [e], {})
                edges.remove(e)
            else:
                engine.apply([e], [], {})
                edges.add(e)
            assert engine.answers() == resident.Scc(labels, edges).answers(), seed
            assert all(engine.rank[a] > engine.rank[b] for a, to in engine.links.items() for b in to)


def test_a_single_update_looks_at_its_surroundings_only():
    class Counted(dict):
        n = 0

        def __getitem__(self, key):
            Counted.n += 1
            return super().__getitem__(key)

        def items(self):
            Counted.n += len(self)
            return super().items()

    edges = [e for i in range(0, 3000, 3) for e in ((i, i + 1), (i + 1, i), (i + 1, i + 2), (i + 2, i + 3))]
    engine = resident.Scc({i: "a" for i in range(3001)}, edges)
    engine.rank = Counted(engine.rank)
    engine.apply([], [(600, 601)], {})
    engine.apply([(605, 603)], [], {})
    assert engine.answers()[605] == 603 and engine.answers()[601] == 601 and Counted.n < 100


@pytest.mark.parametrize("rows", [1_000_000, 40])
def test_one_by_one_by_weak_components(spark, listed, monkeypatch, rows):
    """Three graphs side by side: in tasks, or the largest by DataFrames."""
    monkeypatch.setattr(resident, "TASK_ROWS", rows)
    monkeypatch.setattr(resident, "CALL_ROWS", 20)
    monkeypatch.setattr(resident, "ENTRIES", 20)
    monkeypatch.setattr(resident, "pull_graph", None)
    labels, edges, ins, dele = {90: "a"}, [], [], []
    for i, (n, m) in enumerate(((10, 30), (5, 6), (5, 8))):
        rnd, names, pairs, some = case(i, n, m)
        at = lambda es, i=i: [(a + 100 * i, b + 100 * i) for a, b in es]
        labels |= {v + 100 * i: x for v, x in names.items()}
        edges, dele = edges + at(some), dele + at(rnd.sample(some, 1))
        ins += at(rnd.sample([e for e in pairs if e not in some], 1))
    after = [e for e in edges if e not in dele] + ins
    g, d = Graph(vertices_of(spark, list(labels.items())), edges_of(spark, edges)), delta_of(spark, ins, dele)
    step = lambda module, state: lambda x, y: module.apply_sequential(state(x), [("-", *e) for e in listed(y.deletes)] + [("+", *e) for e in listed(y.inserts)])[0].answers()
    rx = "a.(b.a+c)*.b"
    for start, schema, wide, want in (
        (lambda v, e: [resident.Kws(v, e, KQ)], "root long, total int", step(kws, lambda x: kws.batch(x, KQ)), resident.Kws(labels, after, KQ)),
        (lambda v, e: resident.by_sources(v, e, rx), "u long, v long", step(rpq, lambda x: rpq.batch(x, rx)), resident.Rpq(labels, after, rx)),
        (lambda v, e: [resident.Scc(v, e)], "id long, comp long", step(scc, scc.batch), resident.Scc(labels, after)),
    ):
        got = listed(resident.one_by_one(g, d, start, schema, wide))
        assert len(got) == len(set(got)) and set(got) == rows_of(want)


def rows_of(engine):
    return {tuple(x) for x in engine.rows()}
