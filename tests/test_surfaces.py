"""Files, stores, update logs, SQL functions, streams, measures, reductions and policies."""

import json
import random
import re

import pytest
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep import policy, updates
from graphkeep.functions import measure, querygen, reduce, sqlfn
from graphkeep.functions.regex import parse
from graphkeep.model import Delta, Graph, delta_of, edges_of, vertices_of
from graphkeep.operators import joins, kws, rpq, scc
from graphkeep.plans.iterate import cut, union_all
from graphkeep.sources import encode, files, synthetic, update_log
from graphkeep.sources.store import GraphStore, StateStore
from graphkeep.streaming import maintain as streaming


@pytest.fixture(scope="module")
def graph(spark, sf_dir):
    g = encode.activity(spark, sf_dir)
    return Graph(g.vertices.cache(), g.edges.cache())


def test_files(spark, graph, listed, tmp_path):
    for fmt in files.FORMATS:
        v, e = f"{tmp_path}/{fmt}/v", f"{tmp_path}/{fmt}/e"
        files.write_graph(graph, v, e, fmt)
        back = files.read_graph(spark, v, e, fmt)
        assert listed(back.edges) == listed(graph.edges) and listed(back.vertices) == listed(graph.vertices)
    (tmp_path / "bad.json").write_text('{"seq": 1, "op": "+", "src": 1, "dst": 2}\nnonsense\n')
    kept = files.read_updates(spark, f"{tmp_path}/bad.json", mode="PERMISSIVE").cache()
    assert kept.where("_corrupt_record IS NULL").count() == 1


def test_graph_store(spark, graph, listed, tmp_path):
    store = GraphStore(spark, f"{tmp_path}/g", 8)
    store.write(graph)
    assert listed(store.graph().edges) == listed(graph.edges)
    nodes = graph.vertices.select("id").orderBy("id").limit(3)
    want = graph.edges.join(nodes.withColumnRenamed("id", "src"), "src", "left_semi").select("src", "dst")
    assert listed(store.out_edges(nodes)) == listed(want)
    want = graph.edges.join(nodes.withColumnRenamed("id", "dst"), "dst", "left_semi").select("src", "dst")
    assert listed(store.in_edges(nodes)) == listed(want)
    plan = store.out_edges(nodes)._jdf.queryExecution().executedPlan().toString()
    assert re.search(r"PartitionFilters: \[[^\]]*bucket", plan)


def test_state_store(spark, listed, tmp_path):
    store = StateStore(spark, f"{tmp_path}/s", {"comp": "id"}, 4)
    first = spark.createDataFrame([(i, i) for i in range(20)], "id long, comp long")
    second = first.withColumn("comp", F.when(F.col("id") == 7, 1).otherwise(F.col("comp")).cast("long"))
    assert store.commit({"comp": first}) == 0
    assert store.commit({"comp": second}, {"comp": second.where("id = 7")}) == 1
    assert store.commit({"comp": first}, version=1) == 1
    assert listed(store.load("comp", first.schema)) == listed(second)
    assert listed(store.load("comp", first.schema, 0)) == listed(first)


def test_update_log(spark, tmp_path):
    rows = [{"seq": i, "op": "+-"[i % 2], "src": i, "dst": i + 1} for i in range(10)]
    (tmp_path / "log.json").write_text("\n".join(map(json.dumps, rows)))
    update_log.register(spark)
    assert spark.read.format("graph_updates").option("path", str(tmp_path)).load().count() == 10
    q = spark.readStream.format("graph_updates").option("path", str(tmp_path)).option("rows_per_batch", "4").load()
    s = q.writeStream.format("memory").queryName("log_rows").option("checkpointLocation", f"{tmp_path}/c").trigger(processingTime="1 second").start()
    try:
        for _ in range(40):
            s.processAllAvailable()
            if spark.table("log_rows").count() == 10:
                break
    finally:
        s.stop()
    assert spark.table("log_rows").count() == 10


def test_sql_functions(spark, graph, listed):
    sqlfn.register(spark, graph)
    regex = "view.(click.error)*.purchase"
    assert spark.sql(f"SELECT * FROM rpq_transitions('{regex}')").count() == 4
    assert listed(spark.sql(f"SELECT * FROM regex_stats('{regex}')")) == [(4, 3, 0, 1)]
    words = [(["view", "purchase"],), (["view", "click", "error", "purchase"],), (["view", "click", "purchase"],), (None,)]
    df = spark.createDataFrame(words, "w array<string>").selectExpr(f"word_in_language(w, '{regex}') AS ok")
    assert [r.ok for r in df.collect()] == [True, True, False, None]
    spans = spark.createDataFrame([(1, 3), (2, 5), (8, 9)], "lo long, hi long")
    assert spans.selectExpr("merge_intervals(lo, hi) AS m").first().m == [[1, 5], [8, 9]]
    assert spark.sql("SELECT * FROM unroll_path(1, array(1L, 2L, 3L))").count() == 2
    q = kws.KeywordQuery(("click", "purchase", "error"), 2)
    assert listed(sqlfn.kws_sql(spark, q.keywords, 2)) == listed(kws.batch(graph, q).answers())
    assert listed(sqlfn.rpq_sql(spark, regex, 8)) == listed(rpq.batch(graph, regex).distances().where("dist <= 8").select("u", "v"))


def test_keyword_sql_on_more_than_a_million_walks(spark, listed):
    n, edges = 300, [(i, (i + j) % 300) for i in range(300) for j in range(1, 62)]
    g = Graph(vertices_of(spark, [(i, "ab"[i % 2]) for i in range(n)]), edges_of(spark, edges))
    sqlfn.register(spark, g)
    assert listed(sqlfn.kws_sql(spark, ("a", "b"), 2)) == listed(kws.batch(g, kws.KeywordQuery(("a", "b"), 2)).answers())


def test_stream_reaches_the_batch_answer(spark, graph, sf_dir, listed, tmp_path):
    events = spark.read.parquet(f"{sf_dir}/events.parquet").orderBy("ts", "event_id").coalesce(1).collect()
    schema = spark.read.parquet(f"{sf_dir}/events.parquet").schema
    cut = len(events) // 2
    for n, part in enumerate((events[:cut] + events[:5], events[cut:])):
        spark.createDataFrame(part, schema).coalesce(1).write.mode("append").parquet(f"{tmp_path}/in")
    empty = Graph(graph.vertices.limit(0), graph.edges.limit(0))
    m = streaming.Maintainer(scc.batch(empty), StateStore(spark, f"{tmp_path}/state", {"comp": "id", "q_edge": "csrc", "q_rank": "comp"}, 2), "incremental")
    log = streaming.steps(streaming.event_stream(spark, f"{tmp_path}/in", 1, "400 days"))
    streaming.maintain(log, m, f"{tmp_path}/check").awaitTermination(240)
    assert listed(m.state.graph.edges) == listed(graph.edges)
    assert listed(scc.check(m.state)) == []
    done = len(m.changes)
    m.apply_batch(spark.createDataFrame([], update_log.SCHEMA), 0)
    assert len(m.changes) == done


def test_normalize(spark, listed):
    g = Graph(vertices_of(spark, [(1, "a"), (2, "b")]), edges_of(spark, [(1, 2)]))
    log = spark.createDataFrame(
        [(1, "+", 2, 1, None, None), (2, "-", 2, 1, None, None), (3, "+", 1, 2, None, None), (4, "-", 5, 6, None, None), (5, "+", 1, 3, None, "c"), (6, "-", 1, 2, None, None)],
        update_log.SCHEMA,
    )
    d = updates.normalize(g, log)
    assert (listed(d.inserts), listed(d.deletes), listed(d.new_vertices)) == ([(1, 3)], [(1, 2)], [(3, "c")])
    assert listed(deltas.apply_edges(g, d).edges) == [(1, 3)]


def test_reductions(spark, listed):
    rnd = random.Random(2)
    pairs = [(a, b) for a in range(8) for b in range(8) if a != b]
    edges = rnd.sample(pairs, 12)
    g = Graph(vertices_of(spark, [(i, "x") for i in range(8)]), edges_of(spark, edges))
    d = delta_of(spark, rnd.sample([p for p in pairs if p not in edges], 3), edges[:3])
    for red in (reduce.TO_RPQ, reduce.TO_SCC):
        assert listed(reduce.verify(red, g, 0, d)) == []


def test_policy_and_measures(spark, graph):
    base, d = updates.split(graph, 0.1)
    s = kws.batch(base, kws.KeywordQuery(("click", "purchase"), 2))
    a, change = policy.maintain(s, d)
    b, other = policy.maintain(s, d, share=0.01)
    assert a.answers().exceptAll(b.answers()).count() == 0 and change.exceptAll(other).count() == 0
    m = measure.changed(d, change)
    assert m["changed"] == m["delta_g"] + m["delta_o"] > 0
    assert all(r.touched == r.touched_inside for r in measure.locality_report(deltas.apply_edges(base, d), d, a.stats["touched"], "node", [4]).collect())
    results = spark.createDataFrame([("kws", 0.1, "incremental", 1.0), ("kws", 0.1, "batch", 2.0), ("kws", 0.3, "incremental", 3.0), ("kws", 0.3, "batch", 2.0)], "class string, share double, engine string, sec double")
    assert policy.crossover(results).collect()[0].share == 0.3


def test_padding_leaves_the_touched_rows_alone(spark, graph):
    base, d = updates.split(graph, 0.02)
    q = kws.KeywordQuery(("click", "purchase"), 2)
    pad = lambda df, cols: df.select(*[(F.col(c) + 10_000_000).alias(c) if c in cols else F.col(c) for c in df.columns])
    wide = Graph(base.vertices.unionByName(pad(base.vertices, ["id"])), base.edges.unionByName(pad(base.edges, ["src", "dst"])))
    n = [kws.apply(kws.batch(g, q), d)[0].stats["touched"].count() for g in (base, wide)]
    assert n[0] == n[1]


def test_querygen(graph):
    for seed in range(3):
        r = querygen.rpq(graph, 5, 1, 1, seed)
        assert parse(querygen.text(r)).size() == 5 and r.count("union") == 1
        p = querygen.iso(graph, 3, 3, seed)
        assert len(p.nodes) <= 3 and p.diameter() >= 1
        assert len(querygen.kws(graph, 2, 2, seed).keywords) == 2


def test_synthetic_and_adversarial(spark, listed):
    g = synthetic.generate(spark, 200, 400)
    assert g.edges.where("src = dst").count() == 0 and g.edges.distinct().count() == g.edges.count()
    for kind, n_edges in (("chain", 5), ("cycle", 6), ("star", 10), ("two_chains", 11)):
        assert synthetic.adversarial(spark, kind, 6).edges.count() == n_edges
    cycle = scc.batch(synthetic.adversarial(spark, "cycle", 6))
    after, change = scc.delete(cycle, 2, 3)
    assert after.sizes().count() == 6 and listed(scc.check(after)) == []


def test_determinism_across_partitions(spark, graph, listed):
    q = kws.KeywordQuery(("click", "purchase"), 2)
    want = listed(kws.batch(graph, q).kdist)
    for n in (1, 9):
        g = Graph(graph.vertices.repartition(n), graph.edges.repartition(n))
        assert listed(kws.batch(g, q).kdist) == want


def test_unions_of_held_rows_keep_all(spark, listed):
    df = spark.createDataFrame([(5, 1)], "x long, y int")
    empty, one = cut(df.where("x > 9")), cut(df)
    assert listed(union_all([empty, empty, one, empty])) == [(5, 1)]
    assert listed(union_all([empty, df, empty, one])) == [(5, 1), (5, 1)]


def test_full_diff_and_kernel(spark, listed):
    a = spark.createDataFrame([(1, 1), (2, 2)], "k long, x long")
    b = spark.createDataFrame([(2, 3), (3, 3)], "k long, x long")
    assert sorted((r.k, r.kind) for r in joins.full_diff(a, b, ["k"]).collect()) == [(1, "remove"), (2, "replace"), (3, "add")]
    with pytest.raises(ValueError):
        joins.grouped_kernel(a.withColumn("g", F.lit(1)), "g", lambda d: d, "k long, x long, g int", 1)
    assert Delta(a.limit(0).selectExpr("k AS src", "x AS dst"), b.limit(0).selectExpr("k AS src", "x AS dst"), vertices_of(spark, [])).inverse()
