"""Functions for SQL users: register(spark) makes them known by name."""

from __future__ import annotations

import re
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from graphkeep.functions.regex import build_nfa, parse
from graphkeep.model import Graph
from graphkeep.operators import scc
from graphkeep.operators.lowlink import search


@F.udtf(returnType="s int, label string, t int, is_final boolean")
class RpqTransitions:
    """rpq_transitions(regex): the rows of the reduced automaton; is_final tells of t."""

    def eval(self, regex: str):
        nfa = build_nfa(regex)
        for s, label, t in nfa.transitions:
            yield s, label, t, t in nfa.finals


@F.udtf(returnType="size int, n_concat int, n_union int, n_star int")
class RegexStats:
    """regex_stats(regex): label occurrences and operators."""

    def eval(self, regex: str):
        r = parse(regex)
        yield r.size(), r.count("concat"), r.count("union"), r.count("star")


@F.udtf(returnType="root bigint, step int, src bigint, dst bigint")
class UnrollPath:
    """unroll_path(root, path): the edges of a path of nodes, numbered from 1."""

    def eval(self, root: int, path: list):
        for i, (a, b) in enumerate(zip(path or [], (path or [])[1:]), 1):
            yield root, i, a, b


@F.udtf(returnType="comp bigint, id bigint, num bigint, low bigint, parent bigint")
class LowLinks:
    """lowlinks(TABLE(e) PARTITION BY comp) over edges (comp, src, dst): the depth-first numbers and low
    links of each partition, numbered from 1; a partition has to fit a task."""

    def __init__(self):
        self.comp, self.edges = None, []

    def eval(self, row):
        self.comp = row["comp"]
        self.edges.append((row["src"], row["dst"]))
        if len(self.edges) > scc.KERNEL_ROWS:
            raise ValueError(f"a partition has more than {scc.KERNEL_ROWS} edges")

    def terminate(self):
        if self.edges:
            found, _, _ = search([], self.edges)
            for v, (_, num, low, parent) in found.items():
                yield self.comp, v, num, low, parent


#: The same key for all maps of a subgraph, from its edges: an SQL expression, so it stays in the plan.
CANONICAL_MATCH = """CREATE OR REPLACE TEMPORARY FUNCTION canonical_match(edges ARRAY<STRUCT<s: BIGINT, t: BIGINT>>) RETURNS STRING
RETURN array_join(transform(array_sort(edges), e -> concat_ws('>', CAST(e.s AS STRING), CAST(e.t AS STRING))), ' ')"""


def _word_in_language(labels: pd.Series, regex: pd.Series) -> pd.Series:
    known: dict[str, tuple[re.Pattern, dict[str, str]]] = {}
    found = []
    for word, text in zip(labels, regex):
        if word is None or text is None:
            found.append(None)
            continue
        if text not in known:
            r = parse(text)
            code = {x: chr(0xE000 + i) for i, x in enumerate(sorted(r.labels()))}
            known[text] = re.compile(r.pattern(code)), code
        pattern, code = known[text]
        found.append(bool(pattern.fullmatch("".join(code.get(x, "\0") for x in word))))
    return pd.Series(found, dtype=object)


def _merged_intervals(lo: pd.Series, hi: pd.Series) -> list:
    out: list[list[int]] = []
    for a, b in sorted(zip(lo.tolist(), hi.tolist())):
        if out and a <= out[-1][1]:
            out[-1][1] = max(out[-1][1], b)
        else:
            out.append([a, b])
    return out


word_in_language = F.pandas_udf(_word_in_language, T.BooleanType())


def merge_intervals_udaf():
    """Grouped aggregate: arrays [lo, hi] of the unions of a group's intervals."""

    def run(lo: pd.Series, hi: pd.Series) -> list:
        return _merged_intervals(lo, hi)

    run.__annotations__ = {"lo": pd.Series, "hi": pd.Series, "return": list}
    return F.pandas_udf(run, T.ArrayType(T.ArrayType(T.LongType())), F.PandasUDFType.GROUPED_AGG)


def register(spark: SparkSession, graph: Graph | None = None) -> None:
    """rpq_transitions, regex_stats, unroll_path, lowlinks, word_in_language, merge_intervals,
    canonical_match; views g_vertices and g_edges."""
    spark.udtf.register("lowlinks", LowLinks)
    spark.sql(CANONICAL_MATCH)
    spark.udtf.register("rpq_transitions", RpqTransitions)
    spark.udtf.register("regex_stats", RegexStats)
    spark.udtf.register("unroll_path", UnrollPath)
    spark.udf.register("word_in_language", word_in_language)
    spark.udf.register("merge_intervals", merge_intervals_udaf())
    if graph is not None:
        graph.vertices.createOrReplaceTempView("g_vertices")
        graph.edges.createOrReplaceTempView("g_edges")


def _quoted(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


def kws_sql(spark: SparkSession, keywords: tuple[str, ...], bound: int) -> DataFrame:
    """(root, total) over the views by one statement, a step for each distance up to the bound.

    A recursive statement keeps a row for each walk, and Spark ends it at a million rows; here each
    step keeps a node and keyword once.
    """
    listed = ", ".join(_quoted(k) for k in keywords)
    steps = [f"near_0 AS (SELECT DISTINCT id AS node, label AS kw, 0 AS d FROM g_vertices WHERE label IN ({listed}))"]
    for i in range(int(bound)):
        steps.append(f"near_{i + 1} AS (SELECT DISTINCT e.src AS node, n.kw, {i + 1} AS d FROM near_{i} n JOIN g_edges e ON e.dst = n.node)")
    every = " UNION ALL ".join(f"SELECT node, kw, d FROM near_{i}" for i in range(len(steps)))
    return spark.sql(f"""
        WITH {", ".join(steps)},
        best AS (SELECT node, kw, min(d) AS dist FROM ({every}) GROUP BY node, kw)
        SELECT node AS root, CAST(sum(dist) AS INT) AS total FROM best GROUP BY node HAVING count(*) = {len(set(keywords))}""")


def rpq_sql(spark: SparkSession, regex: str, max_len: int) -> DataFrame:
    """(u, v) joined by words of up to max_len labels, over the views, by one recursive statement."""
    t = f"rpq_transitions({_quoted(regex)})"
    return spark.sql(f"""
        WITH RECURSIVE t AS (SELECT * FROM {t}),
        marks(u, v, s, f, d) AS (
          SELECT g.id, g.id, t.t, t.is_final, 1 FROM g_vertices g JOIN t ON t.s = 0 AND t.label = g.label
          UNION ALL SELECT m.u, e.dst, t.t, t.is_final, m.d + 1 FROM marks m JOIN g_edges e ON e.src = m.v
            JOIN g_vertices g ON g.id = e.dst JOIN t ON t.s = m.s AND t.label = g.label WHERE m.d < {int(max_len)})
        SELECT DISTINCT u, v FROM marks WHERE f""")


def scc_sql_view(spark: SparkSession, graph: Graph, name: str = "g_components") -> None:
    """A view (id, comp) of the components, which one statement can't express on cyclic graphs."""
    scc.batch(graph).comp.createOrReplaceTempView(name)
