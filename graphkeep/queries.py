"""Driver queries of the graph methods, each with the same answer in DuckDB's SQL where SQL has one."""

from __future__ import annotations

import uuid
from collections.abc import Callable

import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep import updates
from graphkeep.functions import measure, reduce, sqlfn
from graphkeep.functions.pattern import Pattern, pattern
from graphkeep.functions.regex import build_nfa
from graphkeep.model import Delta, Graph, edges_of, vertices_of
from graphkeep.operators import iso, joins, kws, resident, rpq, scc, scc_dynamic, ssrp
from graphkeep.plans.iterate import cut, shared_dir
from graphkeep.plans import order
from graphkeep.plans.locality import ball
from graphkeep.sources import encode, synthetic
from graphkeep.streaming import maintain

Query = Callable[[SparkSession, str], DataFrame]

SHARE = 0.1
KEYWORDS = ("click", "purchase", "error")
TRADE_KEYWORDS = ("PROMO", "NATION_7", "P")
REGEX = {
    3: "view.click*.purchase",
    4: "view.(click.error)*.purchase",
    5: "view.(click.error+view)*.purchase",
    6: "(view+signup).(click.error+view)*.purchase",
    7: "(view+signup).(click.error+view)*.(purchase+signup)",
}
TRIANGLE = pattern({"a": "view", "b": "click", "c": "error"}, [("a", "b"), ("b", "c"), ("c", "a")])
CHAIN = pattern(
    {"c": "BUILDING", "o": "F", "p": "PROMO", "s": "NATION_7"}, [("c", "o"), ("o", "c"), ("o", "p"), ("p", "s")]
)
TWO_ORDERS = pattern(
    {"c": "BUILDING", "x": "F", "y": "F", "p": "PROMO"},
    [("c", "x"), ("x", "c"), ("c", "y"), ("y", "c"), ("x", "p"), ("y", "p")],
)
FAMILY = {
    3: [("a", "b"), ("b", "a"), ("b", "c"), ("c", "b"), ("a", "c")],
    4: [("a", "b"), ("b", "a"), ("b", "c"), ("c", "a"), ("c", "d"), ("d", "c")],
    5: [("a", "b"), ("b", "a"), ("b", "c"), ("c", "a"), ("c", "d"), ("d", "c"), ("d", "e")],
    6: [("a", "b"), ("b", "a"), ("b", "c"), ("c", "a"), ("c", "d"), ("d", "c"), ("d", "e"), ("e", "f")],
    7: [("a", "b"), ("b", "a"), ("b", "c"), ("c", "a"), ("c", "d"), ("d", "c"), ("d", "e"), ("e", "f"), ("f", "g")],
}


def family(n: int) -> Pattern:
    return pattern(dict.fromkeys("abcdefg"[:n]), FAMILY[n])


def _stored(g: Graph) -> Graph:
    return Graph(cut(g.vertices, "vertices", small=False), cut(g.edges, "edges", small=False))


def _activity(spark: SparkSession, sf_dir: str) -> Graph:
    return _stored(encode.activity(spark, sf_dir))


def _split(spark: SparkSession, sf_dir: str, share: float = SHARE, rho: float = 1.0, encoding=encode.activity) -> tuple[Graph, Delta]:
    base, d = updates.split(_stored(encoding(spark, sf_dir)), share, rho)
    return Graph(base.vertices, cut(base.edges, "edges", small=False)), Delta(cut(d.inserts, "ins"), cut(d.deletes, "del"), d.new_vertices)


def _first(d: DataFrame, n: int = 1) -> list[tuple[int, int]]:
    return [(r.src, r.dst) for r in d.orderBy("src", "dst").limit(n).collect()]


def _one_by_one(encoding, start: Callable, columns: str, module, batch: Callable, owner: str | None = None) -> Query:
    """All updates of a batch, one after the other, by resident engines of groups that no edge leaves;
    groups too large for a task are updated by the module's single updates of what batch gives."""

    def wide(graph: Graph, delta: Delta) -> DataFrame:
        inserts, deletes, _ = resident.pull_delta(delta)
        return module.apply_sequential(batch(graph), [(op, *edge) for op, edge in resident.in_turn(inserts, deletes)])[0].answers()

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir, encoding=encoding)
        return resident.one_by_one(base, delta, start, columns, wide, owner)

    return run


def _source(g: Graph) -> int:
    """The node with the most edges out, the smallest of those."""
    return g.edges.groupBy("src").count().orderBy(F.desc("count"), "src").first().src


# --- SQL building blocks -------------------------------------------------------------------------

ACTIVITY = """
ev AS (SELECT event_id, ts, user_id, event_type, user_id * 1000
    + 10 * (CAST(regexp_extract(props, '"k": ?([0-9]+)', 1) AS BIGINT) // 10)
    + CASE event_type WHEN 'click' THEN 0 WHEN 'error' THEN 1 WHEN 'purchase' THEN 2 WHEN 'signup' THEN 3 WHEN 'view' THEN 4 END AS node
  FROM events),
st AS (SELECT node AS src, lead(node) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS dst, event_type AS label FROM ev),
v AS (SELECT DISTINCT src AS id, label FROM st),
alle AS (SELECT DISTINCT src, dst FROM st WHERE dst IS NOT NULL AND src <> dst)
"""
TRADE = """
v AS (SELECT c_custkey * 4 AS id, c_mktsegment AS label FROM customer
  UNION ALL SELECT o_orderkey * 4 + 1, o_orderstatus FROM orders
  UNION ALL SELECT p_partkey * 4 + 2, p_type FROM part
  UNION ALL SELECT s_suppkey * 4 + 3, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey),
alle AS (SELECT DISTINCT * FROM (
  SELECT o_custkey * 4 AS src, o_orderkey * 4 + 1 AS dst FROM orders
  UNION ALL SELECT o_orderkey * 4 + 1, o_custkey * 4 FROM orders WHERE o_orderstatus = 'F'
  UNION ALL SELECT l_orderkey * 4 + 1, l_partkey * 4 + 2 FROM lineitem WHERE l_returnflag <> 'R'
  UNION ALL SELECT l_partkey * 4 + 2, l_orderkey * 4 + 1 FROM lineitem WHERE l_returnflag = 'R'
  UNION ALL SELECT l_partkey * 4 + 2, l_suppkey * 4 + 3 FROM lineitem))
"""
SIMILARITY = """
vec AS (SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS e FROM embeddings WHERE embedding IS NOT NULL),
v AS (SELECT vec_id AS id, CAST(label AS VARCHAR) AS label FROM vec),
near AS (SELECT a.vec_id AS src, b.vec_id AS dst,
    row_number() OVER (PARTITION BY a.vec_id ORDER BY list_cosine_similarity(a.e, b.e) DESC, b.vec_id) AS r
  FROM vec a JOIN vec b ON a.vec_id <> b.vec_id),
alle AS (SELECT src, dst FROM near WHERE r <= 3)
"""
WEB = """
p AS (SELECT concat('page:', page_id) AS p, regexp_extract(coalesce(url, ''), '^[A-Za-z]+://([^/?#:]+)', 1) AS h, html FROM pages),
l AS (SELECT p, concat('host:', h) AS t, 'host' AS label FROM p
  UNION ALL SELECT p, concat('target:', x), x FROM (SELECT p, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS x FROM p)),
v AS (SELECT DISTINCT * FROM (SELECT ('0x' || substr(md5(p), 1, 15))::BIGINT AS id, 'page' AS label FROM l
  UNION ALL SELECT ('0x' || substr(md5(t), 1, 15))::BIGINT, label FROM l)),
alle AS (SELECT DISTINCT ('0x' || substr(md5(p), 1, 15))::BIGINT AS src, ('0x' || substr(md5(t), 1, 15))::BIGINT AS dst FROM l)
"""
DIALOGUE = """
c AS (SELECT conv_id, turn, min(role) AS role FROM conversations GROUP BY conv_id, turn),
v AS (SELECT conv_id * 1000 + turn AS id, role AS label FROM c),
alle AS (SELECT a.conv_id * 1000 + a.turn AS src, b.conv_id * 1000 + b.turn AS dst FROM c a JOIN c b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1)
"""
CORPUS = """
k AS (SELECT doc_id, max(quality) AS q, max(toxic) AS t FROM labels GROUP BY doc_id),
d AS (SELECT doc_id, text, lang, source, ('0x' || substr(md5(concat('doc:', doc_id)), 1, 15))::BIGINT AS id FROM documents),
i AS (SELECT ('0x' || substr(md5(concat('item:', item_id)), 1, 15))::BIGINT AS id,
    concat(' ', trim(regexp_replace(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+', ' ', 'g')), ' ') AS whole FROM benchmark),
n AS (SELECT id, concat(' ', trim(regexp_replace(lower(coalesce(text, '')), '[^\\p{L}\\p{N}]+', ' ', 'g')), ' ') AS norm FROM d),
v AS (SELECT DISTINCT * FROM (
  SELECT id, coalesce('q' || q || 't' || t, 'unmarked') AS label FROM d LEFT JOIN k ON d.doc_id = k.doc_id
  UNION ALL SELECT ('0x' || substr(md5('lang:' || lang), 1, 15))::BIGINT, 'lang' FROM d WHERE lang IS NOT NULL
  UNION ALL SELECT ('0x' || substr(md5('source:' || source), 1, 15))::BIGINT, 'source' FROM d WHERE source IS NOT NULL
  UNION ALL SELECT id, 'item' FROM i)),
w AS (SELECT id, doc_id, lead(id) OVER (PARTITION BY text ORDER BY doc_id) AS twin, lead(doc_id) OVER (PARTITION BY text ORDER BY doc_id) AS tid FROM d WHERE text IS NOT NULL),
alle AS (SELECT DISTINCT * FROM (
  SELECT id AS src, ('0x' || substr(md5('lang:' || lang), 1, 15))::BIGINT AS dst FROM d WHERE lang IS NOT NULL
  UNION ALL SELECT id, ('0x' || substr(md5('source:' || source), 1, 15))::BIGINT FROM d WHERE source IS NOT NULL
  UNION ALL SELECT id, twin FROM w WHERE twin IS NOT NULL AND tid <> doc_id
  UNION ALL SELECT n.id, i.id FROM n JOIN i ON i.whole <> '  ' AND contains(n.norm, i.whole)))
"""
GEOGRAPHY = """
v AS (SELECT CAST(r_regionkey AS BIGINT) * 4 AS id, 'region' AS label FROM region
  UNION ALL SELECT CAST(n_nationkey AS BIGINT) * 4 + 1, 'nation' FROM nation
  UNION ALL SELECT CAST(c_custkey AS BIGINT) * 4 + 2, 'customer' FROM customer
  UNION ALL SELECT CAST(s_suppkey AS BIGINT) * 4 + 3, 'supplier' FROM supplier),
alle AS (SELECT DISTINCT * FROM (
  SELECT CAST(n_nationkey AS BIGINT) * 4 + 1 AS src, CAST(n_regionkey AS BIGINT) * 4 AS dst FROM nation
  UNION ALL SELECT CAST(c_custkey AS BIGINT) * 4 + 2, CAST(c_nationkey AS BIGINT) * 4 + 1 FROM customer
  UNION ALL SELECT CAST(s_suppkey AS BIGINT) * 4 + 3, CAST(s_nationkey AS BIGINT) * 4 + 1 FROM supplier))
"""
SYNTH_N, SYNTH_M = 2000, 4000


def _mix_sql(x: str) -> str:
    y = f"((({x}) % 2147483647) * 48271 + 20264) % 2147483647"
    return f"((({y}) * ({y}) + ({y})) % 2147483647)"


SYNTH = f"""
v AS (SELECT i AS id, 'L' || lpad(CAST({_mix_sql('i * 3 + 2')} % 100 AS VARCHAR), 2, '0') AS label FROM range({SYNTH_N}) t(i)),
alle AS (SELECT DISTINCT src, dst FROM (SELECT {_mix_sql('i * 3')} % {SYNTH_N} AS src, {_mix_sql('i * 3 + 1')} % {SYNTH_N} AS dst
  FROM range({SYNTH_M}) t(i)) WHERE src <> dst)
"""

#: A synthetic graph of a vertex for each order and two edges drawn by each.
KEYED = f"""
o AS (SELECT DISTINCT o_orderkey AS k FROM orders WHERE o_orderkey IS NOT NULL),
v AS (SELECT row_number() OVER (ORDER BY k) - 1 AS id, 'L' || lpad(CAST({_mix_sql('k * 3 + 2')} % 100 AS VARCHAR), 2, '0') AS label FROM o),
alle AS (SELECT DISTINCT src, dst FROM (SELECT {_mix_sql('x * 3')} % n AS src, {_mix_sql('x * 3 + 1')} % n AS dst
  FROM (SELECT k * 2 + i AS x FROM o, range(2) r(i)), (SELECT count(*) AS n FROM o)) WHERE src <> dst)
"""


def _with(encoding: str, body: str, share: float = SHARE, rho: float = 1.0, more: str = "", recursive: bool = True) -> str:
    """b: the graph before a batch; ins and del: the batch; e: the graph after it; i1 and d1: the first of each."""
    below, start = updates.bounds(share, rho)
    bucket = "(src * 31 + dst * 17 + 7) % 1000"
    return f"""WITH RECURSIVE {encoding},
ins AS (SELECT src, dst FROM alle WHERE {bucket} < {below}),
b AS (SELECT src, dst FROM alle WHERE {bucket} >= {below}),
del AS (SELECT src, dst FROM b WHERE {bucket} >= {start}),
e AS (SELECT src, dst FROM alle WHERE {bucket} < {start} OR {bucket} < {below}),
i1 AS (SELECT src, dst FROM ins ORDER BY src, dst LIMIT 1),
d1 AS (SELECT src, dst FROM del ORDER BY src, dst LIMIT 1),
bi AS (SELECT * FROM b UNION SELECT * FROM i1),
bd AS (SELECT * FROM b EXCEPT SELECT * FROM d1){more}
{body}"""


def _kws_sql(edges: str, name: str, keywords: tuple[str, ...], bound: int, carriers: str = "") -> str:
    """CTEs name_k (node, kw, dist) and name (root, total)."""
    listed = ", ".join(f"'{k}'" for k in keywords)
    start = carriers or f"SELECT id, label, 0 FROM v WHERE label IN ({listed})"
    return f""",
{name}_r(node, kw, d) AS ({start} UNION SELECT {edges}.src, r.kw, r.d + 1 FROM {name}_r r JOIN {edges} ON {edges}.dst = r.node WHERE r.d < {bound}),
{name}_k AS (SELECT node, kw, CAST(min(d) AS INTEGER) AS dist FROM {name}_r GROUP BY node, kw),
{name} AS (SELECT node AS root, CAST(sum(dist) AS INTEGER) AS total FROM {name}_k GROUP BY node HAVING count(*) = {len(keywords)})"""


def _rpq_sql(edges: str, name: str, regex: str, where: str = "") -> str:
    """CTEs name_m (u, v, s) and name (u, v)."""
    nfa = build_nfa(regex)
    rows = ", ".join(f"({s}, '{x}', {t})" for s, x, t in nfa.transitions)
    finals = ", ".join(map(str, sorted(nfa.finals - {0}))) or "-1"
    return f""",
{name}_t(s, label, t) AS (VALUES {rows}),
{name}_m(u, v, s) AS (
  SELECT v.id, v.id, t.t FROM v JOIN {name}_t t ON t.s = 0 AND t.label = v.label {where}
  UNION SELECT m.u, e.dst, t.t FROM {name}_m m JOIN {edges} e ON e.src = m.v JOIN v ON v.id = e.dst JOIN {name}_t t ON t.s = m.s AND t.label = v.label),
{name} AS (SELECT DISTINCT u, v FROM {name}_m WHERE s IN ({finals}))"""


def _scc_sql(edges: str, name: str) -> str:
    """CTE name (id, comp)."""
    return f""",
{name}_c(a, b) AS (SELECT src, dst FROM {edges} UNION SELECT c.a, e.dst FROM {name}_c c JOIN {edges} e ON e.src = c.b),
{name} AS (SELECT v.id, least(v.id, coalesce(min(x.b), v.id)) AS comp FROM (SELECT DISTINCT id FROM v) v
  LEFT JOIN (SELECT f.a, f.b FROM {name}_c f JOIN {name}_c g ON f.a = g.b AND f.b = g.a) x ON x.a = v.id GROUP BY v.id)"""


def _iso_steps(edges: str, name: str, p: Pattern) -> str:
    """CTEs that join a pattern's edges one by one, each kept, the last called name_m with the nodes as columns."""
    order, names, out = p.order(0), [], []
    for step, i in enumerate(order):
        a, b = p.edges[i]
        fit = [f"x.label = '{p.labels[a]}'"] * (p.labels[a] is not None) + [f"y.label = '{p.labels[b]}'"] * (p.labels[b] is not None)
        edge = f"(SELECT src, dst FROM {edges} JOIN v x ON x.id = src JOIN v y ON y.id = dst WHERE {' AND '.join(['src <> dst', *fit])})"
        new = [n for n in (a, b) if n not in names]
        on = [f"m.{n} = e.{c}" for n, c in ((a, "src"), (b, "dst")) if n in names]
        on += [f"m.{o} <> e.{'src' if n == a else 'dst'}" for n in new for o in names]
        fresh = [f"e.{'src' if n == a else 'dst'} AS {n}" for n in new]
        source = f"{edge} e" if not step else f"{name}_{step - 1} m JOIN {edge} e ON {' AND '.join(on)}"
        out.append(f"{name}_{step} AS MATERIALIZED (SELECT {', '.join([f'm.{n}' for n in names] + fresh)} FROM {source})")
        names += new
    out.append(f"{name}_m AS (SELECT {', '.join(p.labels)} FROM {name}_{len(order) - 1})")
    return ",\n" + ",\n".join(out)


def _iso_sql(edges: str, name: str, p: Pattern) -> str:
    """CTE name: the pattern's nodes and match_key."""
    pairs = ", ".join(f"struct_pack(s := {a}, t := {b})" for a, b in p.edges)
    key = f"array_to_string(list_transform(list_sort([{pairs}]), lambda g: concat(struct_extract(g, 's'), '>', struct_extract(g, 't'))), ' ')"
    names = ", ".join(p.labels)
    return f"""{_iso_steps(edges, name, p)},
{name}_k AS (SELECT *, {key} AS match_key, row_number() OVER (PARTITION BY {key} ORDER BY {names}) AS r FROM {name}_m),
{name} AS (SELECT {names}, match_key FROM {name}_k WHERE r = 1)"""


def _reach_sql(edges: str, name: str, source: str) -> str:
    return f""",
{name}(id) AS (SELECT {source} UNION SELECT e.dst FROM {name} r JOIN {edges} e ON e.src = r.id)"""


def _diff_sql(old: str, new: str, columns: str, keys: list[str]) -> str:
    """Change rows with op and kind of two CTEs."""
    same = " AND ".join(f"x.{k} = y.{k}" for k in keys)
    return f"""SELECT {columns}, '-' AS op, CASE WHEN EXISTS (SELECT 1 FROM {new} y WHERE {same}) THEN 'replace' ELSE 'remove' END AS kind
  FROM (SELECT {columns} FROM {old} EXCEPT SELECT {columns} FROM {new}) x
UNION ALL SELECT {columns}, '+', CASE WHEN EXISTS (SELECT 1 FROM {old} y WHERE {same}) THEN 'replace' ELSE 'add' END
  FROM (SELECT {columns} FROM {new} EXCEPT SELECT {columns} FROM {old}) x"""


SOURCE_SQL = "(SELECT src FROM b GROUP BY src ORDER BY count(*) DESC, src LIMIT 1)"

# --- the queries ---------------------------------------------------------------------------------

_queries: dict[str, Query] = {}
_oracles: dict[str, str] = {}


def _register(name: str, query: Query, sql: str | None = None) -> None:
    _queries[name] = query
    if sql:
        _oracles[name] = sql


def _plain(encoding: str, body: str) -> str:
    return f"WITH {encoding} {body}"


for _name, _sql in {
    "activity": ACTIVITY, "trade": TRADE, "similarity": SIMILARITY, "web": WEB,
    "dialogue": DIALOGUE, "corpus": CORPUS, "geography": GEOGRAPHY,
}.items():
    _enc = getattr(encode, _name)
    _register(f"enc_{_name}_vertices", lambda s, d, f=_enc: f(s, d).vertices, _plain(_sql, "SELECT id, label FROM v"))
    _register(f"enc_{_name}_edges", lambda s, d, f=_enc: f(s, d).edges, _plain(_sql, "SELECT src, dst FROM alle"))


def _synth(spark: SparkSession, sf_dir: str = "") -> Graph:
    return synthetic.generate(spark, SYNTH_N, SYNTH_M)




def _keyed(spark: SparkSession, sf_dir: str) -> Graph:
    return synthetic.from_keys(encode.table(spark, sf_dir, "orders"), "o_orderkey")


_register("enc_synth_vertices", lambda s, d: _keyed(s, d).vertices, _plain(KEYED, "SELECT id, label FROM v"))
_register("enc_synth_edges", lambda s, d: _keyed(s, d).edges, _plain(KEYED, "SELECT src, dst FROM alle"))
_register("upd_split_inserts", lambda s, d: updates.split(encode.activity(s, d), SHARE)[1].inserts, _with(ACTIVITY, "SELECT * FROM ins"))
_register("upd_split_deletes", lambda s, d: updates.split(encode.activity(s, d), SHARE)[1].deletes, _with(ACTIVITY, "SELECT * FROM del"))


def _support(spark: SparkSession, sf_dir: str) -> DataFrame:
    item = encode.table(spark, sf_dir, "lineitem")
    rows = item.select((F.col("l_partkey") * 4 + 2).alias("src"), (F.col("l_suppkey") * 4 + 3).alias("dst"), "l_linenumber")
    return updates.support_delta(updates.support(rows.where("l_linenumber > 1")), rows.where("l_linenumber = 1"), rows.where("l_linenumber = 2"))[0]


_register(
    "upd_support", _support,
    """SELECT l_partkey * 4 + 2 AS src, l_suppkey * 4 + 3 AS dst, CAST(sum(CASE WHEN l_linenumber = 2 THEN 0 ELSE 1 END) AS BIGINT) AS cnt
FROM lineitem GROUP BY 1, 2 HAVING sum(CASE WHEN l_linenumber = 2 THEN 0 ELSE 1 END) > 0""",
)


def _ball(d: int) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir, 0.01)
        return ball(base, delta, d).edges

    return run


for _d in (1, 2):
    _register(
        f"d_neighbor_{_d}", _ball(_d),
        _with(ACTIVITY, f"""SELECT b.src, b.dst FROM b WHERE src IN (SELECT id FROM near) AND dst IN (SELECT id FROM near)""", 0.01, more=f""",
near(id, h) AS (SELECT src, 0 FROM ins UNION SELECT dst, 0 FROM ins UNION SELECT src, 0 FROM del UNION SELECT dst, 0 FROM del
  UNION SELECT x.t, n.h + 1 FROM near n JOIN (SELECT src AS s, dst AS t FROM b UNION SELECT dst, src FROM b) x ON x.s = n.id WHERE n.h < {_d})"""),
    )

# keyword search

KQ = kws.KeywordQuery(KEYWORDS, 2)


def _kws_on(base: Graph) -> kws.KwsState:
    return kws.batch(base, KQ)


def _kws(step: Callable[[kws.KwsState, Delta], tuple[kws.KwsState, DataFrame]], change: bool = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir)
        after, d = step(_kws_on(base), delta)
        return d if change else after.answers()

    return run


_kws_all = _kws_sql("alle", "k", KEYWORDS, 2)
_register("kws_batch", lambda s, d: _kws_on(_activity(s, d)).answers(), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_all))
_register("kws_dist", lambda s, d: _kws_on(_activity(s, d)).kdist.select("node", "kw", "dist"), _with(ACTIVITY, "SELECT node, kw, dist FROM k_k", more=_kws_all))
_register(
    "kws_paths", lambda s, d: _kws_on(_activity(s, d)).paths(),
    _with(ACTIVITY, """SELECT k.root, x.kw, x.dist, min(y.node) AS next FROM k JOIN k_k x ON x.node = k.root
LEFT JOIN alle ON alle.src = x.node LEFT JOIN k_k y ON y.node = alle.dst AND y.kw = x.kw AND y.dist = x.dist - 1 GROUP BY 1, 2, 3""", more=_kws_all),
)
_register("kws_batch_trade", lambda s, d: kws.batch(_stored(encode.trade(s, d)), kws.KeywordQuery(TRADE_KEYWORDS, 2)).answers(), _with(TRADE, "SELECT root, total FROM k", more=_kws_sql("alle", "k", TRADE_KEYWORDS, 2)))
_register(
    "kws_token_web", lambda s, d: kws.batch(_stored(encode.web(s, d)), kws.KeywordQuery(("the", "of"), 2, "token")).answers(),
    _with(WEB, "SELECT root, total FROM k", more=_kws_sql("alle", "k", ("the", "of"), 2, "SELECT DISTINCT id, x, 0 FROM (SELECT id, unnest(regexp_split_to_array(label, '[^a-zA-Z0-9_]+')) AS x FROM v) WHERE x IN ('the', 'of')")),
)
_register("kws_insert", _kws(lambda s, d: kws.insert(s, *_first(d.inserts)[0])), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("bi", "k", KEYWORDS, 2)))
_register("kws_delete", _kws(lambda s, d: kws.delete(s, *_first(d.deletes)[0])), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("bd", "k", KEYWORDS, 2)))
_register("kws_apply", _kws(kws.apply), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("e", "k", KEYWORDS, 2)))
_register("kws_delta", _kws(kws.apply, change=True), _with(ACTIVITY, _diff_sql("o", "n", "root, total", ["root"]), more=_kws_sql("b", "o", KEYWORDS, 2) + _kws_sql("e", "n", KEYWORDS, 2)))
_register("kws_apply_seq", _one_by_one(encode.activity, lambda v, e: [resident.Kws(v, e, KQ)], "root long, total int", kws, lambda g: kws.batch(g, KQ), encode.ACTIVITY_OWNER), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("e", "k", KEYWORDS, 2)))
_register("kws_raise_bound", lambda s, d: kws.raise_bound(_kws_on(_activity(s, d)), 3).answers(), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("alle", "k", KEYWORDS, 3)))
_register("kws_at_bound", lambda s, d: kws.at_bound(_kws_on(_activity(s, d)), 1).answers(), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("alle", "k", KEYWORDS, 1)))
_register("kws_topk", lambda s, d: kws.top_k(_kws_on(_activity(s, d)), 20), _with(ACTIVITY, "SELECT root, total FROM k ORDER BY total, root LIMIT 20", more=_kws_all))
_kws_trees = """,
kn AS (SELECT x.node, x.kw, x.dist, min(y.node) AS next FROM k_k x LEFT JOIN alle ON alle.src = x.node
  LEFT JOIN k_k y ON y.node = alle.dst AND y.kw = x.kw AND y.dist = x.dist - 1 GROUP BY 1, 2, 3),
ch(root, kw, loc, d) AS (SELECT k.root, x.kw, k.root, x.dist FROM k JOIN k_k x ON x.node = k.root
  UNION ALL SELECT c.root, c.kw, n.next, c.d - 1 FROM ch c JOIN kn n ON n.node = c.loc AND n.kw = c.kw WHERE c.d > 0),
ed AS (SELECT DISTINCT c.root, c.loc AS s, n.next AS t FROM ch c JOIN kn n ON n.node = c.loc AND n.kw = c.kw WHERE c.d > 0)"""
_register(
    "kws_trees", lambda s, d: kws.trees(_kws_on(_activity(s, d))).select("root", "total", F.size("edges").alias("n_edges"), "is_tree"),
    _with(ACTIVITY, """SELECT k.root, k.total, CAST(count(e.s) AS INTEGER) AS n_edges, count(e.t) = count(DISTINCT e.t) AS is_tree
FROM k LEFT JOIN ed e ON e.root = k.root GROUP BY 1, 2""", more=_kws_all + _kws_trees),
)


def _trees_change(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    before = _kws_on(base)
    return kws.trees_change(before, kws.apply(before, delta)[0]).select("root", "total", F.size("edges").alias("n_edges"), "op", "kind")


def _trees_of(edges: str, name: str, k: str) -> str:
    """CTE name (root, total, tree), tree being the sorted edges as text, over the keyword search k."""
    return f""",
{name}_n AS (SELECT x.node, x.kw, x.dist, min(y.node) AS next FROM {k}_k x LEFT JOIN {edges} e ON e.src = x.node
  LEFT JOIN {k}_k y ON y.node = e.dst AND y.kw = x.kw AND y.dist = x.dist - 1 GROUP BY 1, 2, 3),
{name}_c(root, kw, loc, d) AS (SELECT k.root, x.kw, k.root, x.dist FROM {k} k JOIN {k}_k x ON x.node = k.root
  UNION ALL SELECT c.root, c.kw, n.next, c.d - 1 FROM {name}_c c JOIN {name}_n n ON n.node = c.loc AND n.kw = c.kw WHERE c.d > 0),
{name}_e AS (SELECT DISTINCT c.root, c.loc AS s, n.next AS t FROM {name}_c c JOIN {name}_n n ON n.node = c.loc AND n.kw = c.kw WHERE c.d > 0),
{name} AS (SELECT k.root, k.total, CAST(count(e.s) AS INTEGER) AS n_edges, coalesce(string_agg(concat(e.s, '>', e.t), ' ' ORDER BY e.s, e.t), '') AS tree
  FROM {k} k LEFT JOIN {name}_e e ON e.root = k.root GROUP BY 1, 2)"""


_register(
    "kws_trees_change", _trees_change,
    _with(ACTIVITY, """SELECT root, total, n_edges, '-' AS op, CASE WHEN root IN (SELECT root FROM tn) THEN 'replace' ELSE 'remove' END AS kind
  FROM (SELECT * FROM t0 EXCEPT SELECT * FROM tn)
UNION ALL SELECT root, total, n_edges, '+', CASE WHEN root IN (SELECT root FROM t0) THEN 'replace' ELSE 'add' END FROM (SELECT * FROM tn EXCEPT SELECT * FROM t0)""",
          more=_kws_sql("b", "o", KEYWORDS, 2) + _kws_sql("e", "n", KEYWORDS, 2) + _trees_of("b", "t0", "o") + _trees_of("e", "tn", "n")),
)
_register("kws_check", lambda s, d: kws.check(kws.apply(_kws_on(_split(s, d)[0]), _split(s, d)[1])[0]), "SELECT CAST(NULL AS BIGINT) AS node, '' AS kw, 0 AS dist, CAST(NULL AS BIGINT) AS next, '' AS side WHERE false")
for _m, _b in ((2, 1), (3, 2), (4, 3), (5, 4)):
    _kw = ("click", "purchase", "error", "view", "signup")[:_m]
    _register(f"kws_m{_m}_b{_b}", lambda s, d, k=_kw, b=_b: kws.batch(_activity(s, d), kws.KeywordQuery(k, b)).answers(), _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("alle", "k", _kw, _b)))

# regular paths

RX = REGEX[5]
TRADE_REGEX = "BUILDING.(F.BUILDING)*.F.PROMO.NATION_7"


def _rpq(step: Callable[[rpq.RpqState, Delta], tuple[rpq.RpqState, DataFrame]], change: bool = False, rho: float = 1.0) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir, rho=rho)
        after, d = step(rpq.batch(base, RX), delta)
        return d if change else after.answers()

    return run


for _n, _rx in REGEX.items():
    _register(f"rpq_size{_n}", lambda s, d, r=_rx: rpq.batch(_activity(s, d), r).answers(), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("alle", "r", _rx)))
_register("rpq_marks", lambda s, d: rpq.batch(_activity(s, d), RX).pmark.select("u", "v", "s"), _with(ACTIVITY, "SELECT u, v, s FROM r_m", more=_rpq_sql("alle", "r", RX)))
_register("rpq_position", lambda s, d: rpq.batch(_activity(s, d), RX, method="position").answers(), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("alle", "r", RX)))
_register("rpq_derivative", lambda s, d: rpq.batch(_activity(s, d), RX, method="derivative").answers(), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("alle", "r", RX)))
_register("rpq_insert", _rpq(lambda s, d: rpq.insert(s, *_first(d.inserts)[0])), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("bi", "r", RX)))
_register("rpq_delete", _rpq(lambda s, d: rpq.delete(s, *_first(d.deletes)[0])), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("bd", "r", RX)))
_register("rpq_apply", _rpq(rpq.apply), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("e", "r", RX)))
_register("rpq_delta", _rpq(rpq.apply, change=True), _with(ACTIVITY, _diff_sql("o", "n", "u, v", ["u", "v"]), more=_rpq_sql("b", "o", RX) + _rpq_sql("e", "n", RX)))
_register("rpq_apply_seq", _one_by_one(encode.activity, lambda v, e: resident.by_sources(v, e, RX), "u long, v long", rpq, lambda g: rpq.batch(g, RX), encode.ACTIVITY_OWNER), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("e", "r", RX)))
_register("rpq_sources", lambda s, d: rpq.batch(_activity(s, d), REGEX[6], encode.activity(s, d).vertices.where("label = 'signup'").select(F.col("id").alias("u"))).answers(), _with(ACTIVITY, "SELECT u, v FROM r", more=_rpq_sql("alle", "r", REGEX[6], "WHERE v.label = 'signup'")))


def _marks_sql(edges: str, name: str, regex: str) -> str:
    """CTE name_w (u, v, s, d): marked entries with their distances, each kept when it is first reached."""
    rows = ", ".join(f"({s}, '{x}', {t})" for s, x, t in build_nfa(regex).transitions)
    return f""",
{name}_q(s, label, t) AS (VALUES {rows}),
{name}_w(u, v, s, d) USING KEY (u, v, s) AS (
  SELECT v.id, v.id, t.t, 1 FROM v JOIN {name}_q t ON t.s = 0 AND t.label = v.label
  UNION SELECT m.u, e.dst, t.t, min(m.d + 1) FROM {name}_w m JOIN {edges} e ON e.src = m.v JOIN v ON v.id = e.dst
    JOIN {name}_q t ON t.s = m.s AND t.label = v.label
    WHERE NOT EXISTS (SELECT 1 FROM recurring.{name}_w x WHERE x.u = m.u AND x.v = e.dst AND x.s = t.t) GROUP BY 1, 2, 3)"""


_finals = ", ".join(map(str, sorted(build_nfa(RX).finals - {0})))
_register("rpq_distances", lambda s, d: rpq.batch(_activity(s, d), RX).distances(), _with(ACTIVITY, f"SELECT u, v, CAST(min(d) AS INTEGER) AS dist FROM r_w WHERE s IN ({_finals}) GROUP BY 1, 2", more=_marks_sql("alle", "r", RX)))
_register(
    "rpq_supports", lambda s, d: rpq.supports(rpq.batch(_activity(s, d), REGEX[3])),
    _with(ACTIVITY, """SELECT w.u, w.v, w.s, p.v AS pv, p.s AS ps, p.d + 1 = w.d AS nearer FROM r_w p JOIN alle e ON e.src = p.v JOIN v ON v.id = e.dst
JOIN r_q t ON t.s = p.s AND t.label = v.label JOIN r_w w ON w.u = p.u AND w.v = e.dst AND w.s = t.t""", more=_marks_sql("alle", "r", REGEX[3])),
)
_register("rpq_apply_inserts", _rpq(rpq.apply, rho=float("inf")), _with(ACTIVITY, "SELECT u, v FROM r", rho=float("inf"), more=_rpq_sql("e", "r", RX)))
_register("rpq_apply_deletes", _rpq(rpq.apply, rho=0.0), _with(ACTIVITY, "SELECT u, v FROM r", rho=0.0, more=_rpq_sql("e", "r", RX)))
_register("rpq_apply_trade", lambda s, d: _on_trade(s, d, lambda g: rpq.batch(g, TRADE_REGEX), rpq), _with(TRADE, "SELECT u, v FROM r", more=_rpq_sql("e", "r", TRADE_REGEX)))
_register("kws_apply_trade", lambda s, d: _on_trade(s, d, lambda g: kws.batch(g, kws.KeywordQuery(TRADE_KEYWORDS, 2)), kws), _with(TRADE, "SELECT root, total FROM k", more=_kws_sql("e", "k", TRADE_KEYWORDS, 2)))
_register("iso_apply_trade", lambda s, d: _on_trade(s, d, lambda g: iso.batch(g, CHAIN), iso), _with(TRADE, f"SELECT {', '.join(CHAIN.labels)}, match_key FROM m", more=_iso_sql("e", "m", CHAIN)))
_register("scc_apply_synth", lambda s, d: _on_synth(s, scc.batch, scc), _with(SYNTH, "SELECT id, comp FROM c", more=_scc_sql("e", "c")))
_register("kws_apply_synth", lambda s, d: _on_synth(s, lambda g: kws.batch(g, kws.KeywordQuery(("L01", "L02"), 3)), kws), _with(SYNTH, "SELECT root, total FROM k", more=_kws_sql("e", "k", ("L01", "L02"), 3)))


def _on_trade(spark: SparkSession, sf_dir: str, start: Callable, module) -> DataFrame:
    base, delta = _split(spark, sf_dir, encoding=encode.trade)
    return module.apply(start(base), delta)[0].answers()


def _on_synth(spark: SparkSession, start: Callable, module) -> DataFrame:
    base, delta = _split(spark, "", encoding=_synth)
    return module.apply(start(base), delta)[0].answers()


# components


def _scc(step: Callable[[scc.SccState, Delta], tuple[scc.SccState, DataFrame]], change: bool = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir)
        after, d = step(scc.batch(base), delta)
        return d if change else after.answers()

    return run


_scc_all = _scc_sql("alle", "c")
_register("scc_batch", lambda s, d: scc.batch(_activity(s, d)).answers(), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_all))
_register("scc_wcc_kernels", lambda s, d: scc.batch(_activity(s, d), "wcc").answers(), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_all))
_register("scc_superstep", lambda s, d: scc.batch(_stored(encode.similarity(s, d)), "superstep").answers(), _with(SIMILARITY, "SELECT id, comp FROM c", more=_scc_all))
_register("scc_similarity", lambda s, d: scc.batch(_stored(encode.similarity(s, d))).answers(), _with(SIMILARITY, "SELECT id, comp FROM c", more=_scc_all))
_register("scc_geography", lambda s, d: scc.batch(_stored(encode.geography(s, d))).answers(), _with(GEOGRAPHY, "SELECT id, comp FROM c", more=_scc_all))
_register("scc_lowlink_comp", lambda s, d: scc.lowlink(_activity(s, d), owner=encode.ACTIVITY_OWNER)[0].select("id", "comp"), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_all))
_register("scc_lowlink_kinds", lambda s, d: scc.lowlink(_activity(s, d), owner=encode.ACTIVITY_OWNER)[1].groupBy("kind").count())
_register("scc_sizes", lambda s, d: scc.batch(_activity(s, d)).sizes(), _with(ACTIVITY, "SELECT comp, count(*) AS size FROM c GROUP BY comp", more=_scc_all))
_register("scc_quotient", lambda s, d: scc.batch(_activity(s, d)).q_edge, _with(ACTIVITY, "SELECT x.comp AS csrc, y.comp AS cdst, count(*) AS cnt FROM alle JOIN c x ON x.id = src JOIN c y ON y.id = dst WHERE x.comp <> y.comp GROUP BY 1, 2", more=_scc_all))
_register("scc_rank_violations", lambda s, d: _scc_violations(s, d), "SELECT CAST(0 AS BIGINT) AS n")


def _scc_certified(spark: SparkSession, sf_dir: str) -> scc.SccState:
    base, delta = _split(spark, sf_dir)
    return scc.apply(scc.batch(base, certify=True), delta)[0]


def _scc_violations(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    after, _ = scc.apply(scc.batch(base), delta)
    return scc.rank_violations(after).agg(F.count(F.lit(1)).alias("n"))


_register("scc_insert", _scc(lambda s, d: scc.insert(s, *_first(d.inserts)[0])), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_sql("bi", "c")))
_register("scc_delete", _scc(lambda s, d: scc.delete(s, *_first(d.deletes)[0])), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_sql("bd", "c")))
_register("scc_apply", _scc(scc.apply), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_sql("e", "c")))
_register("scc_cert_apply", lambda s, d: _scc_certified(s, d).answers(), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_sql("e", "c")))
_register(
    "scc_cert_spans", lambda s, d: scc.certified(_scc_certified(s, d)),
    _with(ACTIVITY, "SELECT comp, count(*) AS members, count(*) AS out_tree, count(*) AS in_tree FROM c GROUP BY comp HAVING count(*) > 1", more=_scc_sql("e", "c")),
)
_register("scc_delta", _scc(scc.apply, change=True), _with(ACTIVITY, _diff_sql("o", "n", "id, comp", ["id"]), more=_scc_sql("b", "o") + _scc_sql("e", "n")))
_register("scc_apply_seq", _one_by_one(encode.activity, lambda v, e: [resident.Scc(v, e)], "id long, comp long", scc, scc.batch, encode.ACTIVITY_OWNER), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_sql("e", "c")))
_register("scc_dynamic", _scc(scc_dynamic.apply), _with(ACTIVITY, "SELECT id, comp FROM c", more=_scc_sql("e", "c")))

# patterns


def _iso(step: Callable[[iso.IsoState, Delta], tuple[iso.IsoState, DataFrame]], p: Pattern, encoding, change: bool = False) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir, encoding=encoding)
        after, d = step(iso.batch(base, p), delta)
        return d if change else after.answers()

    return run


P3 = family(3)
_p3 = ", ".join(P3.labels) + ", match_key"
_register("iso_batch_triangle", lambda s, d: iso.batch(_activity(s, d), TRIANGLE).answers(), _with(ACTIVITY, f"SELECT {', '.join(TRIANGLE.labels)}, match_key FROM m", more=_iso_sql("alle", "m", TRIANGLE)))
_register("iso_batch_chain", lambda s, d: iso.batch(_stored(encode.trade(s, d)), CHAIN).answers(), _with(TRADE, f"SELECT {', '.join(CHAIN.labels)}, match_key FROM m", more=_iso_sql("alle", "m", CHAIN)))
_register("iso_batch_two_orders", lambda s, d: iso.batch(_stored(encode.trade(s, d)), TWO_ORDERS).answers(), _with(TRADE, f"SELECT {', '.join(TWO_ORDERS.labels)}, match_key FROM m", more=_iso_sql("alle", "m", TWO_ORDERS)))
for _n in FAMILY:
    _register(f"iso_family{_n}", lambda s, d, n=_n: iso.batch(_stored(encode.similarity(s, d)), family(n)).maps, _with(SIMILARITY, f"SELECT {', '.join(family(_n).labels)} FROM f_m", more=_iso_steps("alle", "f", family(_n))))
_register("iso_backtrack", lambda s, d: iso.backtrack(_stored(encode.similarity(s, d)), family(4)), _with(SIMILARITY, "SELECT a, b, c, d FROM f_m", more=_iso_steps("alle", "f", family(4))))
_register("iso_insert", _iso(lambda s, d: iso.insert(s, *_first(d.inserts)[0]), P3, encode.similarity), _with(SIMILARITY, f"SELECT {_p3} FROM m", more=_iso_sql("bi", "m", P3)))
_register("iso_delete", _iso(lambda s, d: iso.delete(s, *_first(d.deletes)[0]), P3, encode.similarity), _with(SIMILARITY, f"SELECT {_p3} FROM m", more=_iso_sql("bd", "m", P3)))
_register("iso_apply", _iso(iso.apply, P3, encode.similarity), _with(SIMILARITY, f"SELECT {_p3} FROM m", more=_iso_sql("e", "m", P3)))
_register("iso_delta", _iso(iso.apply, P3, encode.similarity, change=True), _with(SIMILARITY, _diff_sql("o", "n", _p3, ["match_key"]), more=_iso_sql("b", "o", P3) + _iso_sql("e", "n", P3)))
_register("iso_delta_triangle", _iso(iso.apply, TRIANGLE, encode.activity, change=True), _with(ACTIVITY, _diff_sql("o", "n", ", ".join(TRIANGLE.labels) + ", match_key", ["match_key"]), more=_iso_sql("b", "o", TRIANGLE) + _iso_sql("e", "n", TRIANGLE)))
_register("iso_apply_seq", _one_by_one(encode.similarity, lambda v, e: [resident.Iso(v, e, P3)], ", ".join(f"{n} long" for n in P3.labels) + ", match_key string", iso, lambda g: iso.batch(g, P3)), _with(SIMILARITY, f"SELECT {_p3} FROM m", more=_iso_sql("e", "m", P3)))
_register("iso_edge_index", lambda s, d: iso.edge_index(iso.batch(_stored(encode.similarity(s, d)), P3)), _with(SIMILARITY, "SELECT DISTINCT match_key, src, dst FROM (" + " UNION ALL ".join(f"SELECT match_key, {a} AS src, {b} AS dst FROM m" for a, b in P3.edges) + ")", more=_iso_sql("alle", "m", P3)))

# reachability and reductions


def _ssrp(step: Callable[[rpq.RpqState, Delta], tuple[rpq.RpqState, DataFrame]]) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir)
        return ssrp.reached(step(ssrp.batch(base, _source(base)), delta)[0])

    return run


_register("ssrp_batch", _ssrp(lambda s, d: (s, None)), _with(ACTIVITY, "SELECT id FROM r", more=_reach_sql("b", "r", SOURCE_SQL)))
_register("ssrp_insert", _ssrp(lambda s, d: ssrp.insert(s, *_first(d.inserts)[0])), _with(ACTIVITY, "SELECT id FROM r", more=_reach_sql("bi", "r", SOURCE_SQL)))
_register("ssrp_delete", _ssrp(lambda s, d: ssrp.delete(s, *_first(d.deletes)[0])), _with(ACTIVITY, "SELECT id FROM r", more=_reach_sql("bd", "r", SOURCE_SQL)))
_register("ssrp_apply", _ssrp(ssrp.apply), _with(ACTIVITY, "SELECT id FROM r", more=_reach_sql("e", "r", SOURCE_SQL)))


def _reduced(red: reduce.DeltaReduction) -> Query:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        base, delta = _split(spark, sf_dir)
        return reduce.reduced_change(red, base, _source(base), delta)

    return run


_reduced_sql = _with(ACTIVITY, """SELECT id, '-' AS op FROM (SELECT id FROM o EXCEPT SELECT id FROM n)
UNION ALL SELECT id, '+' FROM (SELECT id FROM n EXCEPT SELECT id FROM o)""", more=_reach_sql("b", "o", SOURCE_SQL) + _reach_sql("e", "n", SOURCE_SQL))  # fmt: skip
_register("red_ssrp_rpq", _reduced(reduce.TO_RPQ), _reduced_sql)
_register("red_ssrp_scc", _reduced(reduce.TO_SCC), _reduced_sql)

# measures


def _meas_changed(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    _, change = kws.apply(_kws_on(base), delta)
    d = measure.changed(delta, change)
    return spark.createDataFrame([(d["delta_g"], d["delta_o"], d["changed"])], "delta_g long, delta_o long, changed long")


_register(
    "meas_changed", _meas_changed,
    _with(ACTIVITY, """SELECT g AS delta_g, o AS delta_o, g + o AS changed FROM (SELECT
  (SELECT count(*) FROM ins) + (SELECT count(*) FROM del) AS g,
  (SELECT count(*) FROM (SELECT * FROM o EXCEPT SELECT * FROM n)) + (SELECT count(*) FROM (SELECT * FROM n EXCEPT SELECT * FROM o)) AS o)""",
          more=_kws_sql("b", "o", KEYWORDS, 2) + _kws_sql("e", "n", KEYWORDS, 2)),
)


def _meas_aff(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    before = _kws_on(base)
    after, _ = kws.apply(before, delta)
    return measure.aff({"kdist": before.kdist.select("node", "kw", "dist")}, {"kdist": after.kdist})


_register(
    "meas_aff_kws", _meas_aff,
    _with(ACTIVITY, """SELECT 'kdist' AS kind, (SELECT count(*) FROM (SELECT * FROM o_k EXCEPT SELECT * FROM n_k)) + (SELECT count(*) FROM (SELECT * FROM n_k EXCEPT SELECT * FROM o_k)) AS n""",
          more=_kws_sql("b", "o", KEYWORDS, 2) + _kws_sql("e", "n", KEYWORDS, 2)),
)


def _meas_aff_scc(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    before = scc.batch(base)
    after, _ = scc.apply(before, delta)
    kept = ("comp", "q_edge")
    return measure.aff({k: before.aux()[k] for k in kept}, {k: after.aux()[k] for k in kept})


def _quotient_sql(edges: str, comp: str) -> str:
    return f"SELECT x.comp AS csrc, y.comp AS cdst, count(*) AS cnt FROM {edges} z JOIN {comp} x ON x.id = z.src JOIN {comp} y ON y.id = z.dst WHERE x.comp <> y.comp GROUP BY 1, 2"


def _apart(old: str, new: str) -> str:
    return f"(SELECT count(*) FROM (SELECT * FROM {old} EXCEPT SELECT * FROM {new})) + (SELECT count(*) FROM (SELECT * FROM {new} EXCEPT SELECT * FROM {old}))"


_register(
    "meas_aff_scc", _meas_aff_scc,
    _with(ACTIVITY, f"SELECT 'comp' AS kind, {_apart('o', 'n')} AS n UNION ALL SELECT 'q_edge', {_apart('oq', 'nq')}",
          more=_scc_sql("b", "o") + _scc_sql("e", "n") + f", oq AS ({_quotient_sql('b', 'o')}), nq AS ({_quotient_sql('e', 'n')})"),
)


def _meas_aff_rpq(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The affected area of path queries: marked entries that come or go."""
    base, delta = _split(spark, sf_dir)
    before = rpq.batch(base, RX)
    after, _ = rpq.apply(before, delta)
    return measure.aff({"pmark": before.pmark.select("u", "v", "s")}, {"pmark": after.pmark})


_register("meas_aff_rpq", _meas_aff_rpq, _with(ACTIVITY, f"SELECT 'pmark' AS kind, {_apart('o_m', 'n_m')} AS n", more=_rpq_sql("b", "o", RX) + _rpq_sql("e", "n", RX)))


def _meas_settled(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    twice = [
        measure.settled_twice(kws.apply(_kws_on(base), delta)[0].stats["settled"], ["node", "kw"]),
        measure.settled_twice(rpq.apply(rpq.batch(base, RX), delta)[0].stats["settled"], rpq.ENTRY),
    ]
    return twice[0].withColumn("kind", F.lit("kws")).unionByName(twice[1].withColumn("kind", F.lit("rpq")))


_register("meas_settled_twice", _meas_settled, "SELECT 'kws' AS kind, CAST(0 AS BIGINT) AS n UNION ALL SELECT 'rpq', 0")


def _meas_ranks(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir)
    before = scc.batch(base)
    after, _ = scc.apply(before, delta)
    searched = spark.createDataFrame([(after.stats["windows"], after.stats["searched"], after.stats["ranked"])], "windows long, searched long, ranked long")
    return measure.rank_changes(before.q_rank, after.q_rank).crossJoin(searched)


_register("meas_rank_changes", _meas_ranks)


def _meas_cost(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Jobs, stages, tasks, rows and bytes of a batch run and of a batch of updates."""
    base, delta = _split(spark, sf_dir)
    before, first = measure.spark_cost(spark, lambda: _kws_on(base))
    _, second = measure.spark_cost(spark, lambda: kws.apply(before, delta)[1].count())
    rows = [(what, k, int(v)) for what, cost in (("batch", first), ("apply", second)) for k, v in sorted(cost.items())]
    return spark.createDataFrame(rows, "what string, cost string, n long")


_register("meas_spark_cost", _meas_cost)


def _meas_locality(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir, 0.01)
    after, _ = kws.apply(_kws_on(base), delta)
    found = measure.locality_report(deltas.apply_edges(base, delta), delta, after.stats["touched"], "node", [2 * KQ.bound])
    return found.select((F.col("touched") - F.col("touched_inside")).alias("outside"))


_register("meas_locality", _meas_locality, "SELECT CAST(0 AS BIGINT) AS outside")
_register(
    "meas_ball", lambda s, d: measure.ball_size(*_split(s, d, 0.01), 2),
    _with(ACTIVITY, """SELECT (SELECT count(DISTINCT id) FROM near) AS nodes,
(SELECT count(*) FROM b WHERE src IN (SELECT id FROM near) AND dst IN (SELECT id FROM near)) AS edges""", 0.01, more=""",
near(id, h) AS (SELECT src, 0 FROM ins UNION SELECT dst, 0 FROM ins UNION SELECT src, 0 FROM del UNION SELECT dst, 0 FROM del
  UNION SELECT x.t, n.h + 1 FROM near n JOIN (SELECT src AS s, dst AS t FROM b UNION SELECT dst, src FROM b) x ON x.s = n.id WHERE n.h < 2)"""),
)
_register(
    "meas_degrees", lambda s, d: _activity(s, d).degrees(),
    _plain(ACTIVITY, "SELECT id, (SELECT count(*) FROM alle WHERE src = id) AS n_out, (SELECT count(*) FROM alle WHERE dst = id) AS n_in FROM v"),
)

# relational operators


def _asof(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = encode.table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type")
    left = e.where("event_type = 'error'").select("event_id", "user_id", "ts")
    right = e.where("event_type = 'purchase'").groupBy("user_id", "ts").agg(F.max("event_id").alias("purchase_id"))
    return joins.asof_join(left, right, ["user_id"], "ts", "7 days").select("event_id", "purchase_id")


_register(
    "rel_asof_join", _asof,
    """WITH r AS (SELECT user_id, ts, max(event_id) AS purchase_id FROM events WHERE event_type = 'purchase' GROUP BY 1, 2)
SELECT l.event_id, CASE WHEN r.ts + INTERVAL 7 DAY >= l.ts THEN r.purchase_id END AS purchase_id
FROM (SELECT * FROM events WHERE event_type = 'error') l ASOF LEFT JOIN r ON l.user_id = r.user_id AND l.ts >= r.ts""",
)


def _range(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = encode.table(spark, sf_dir, "part").select("p_partkey", F.col("p_size").cast("bigint").alias("p_size"))
    spans = encode.table(spark, sf_dir, "nation").select(
        "n_nationkey", F.col("n_nationkey").cast("bigint").alias("lo"), (F.col("n_nationkey") * 2 + 1).cast("bigint").alias("hi")
    )
    return joins.range_join(part, spans, "p_size", "lo", "hi", 8).select("p_partkey", "n_nationkey")


_register("rel_range_join", _range, "SELECT p_partkey, n_nationkey FROM part JOIN nation ON p_size BETWEEN n_nationkey AND n_nationkey * 2 + 1")


def _salted(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = encode.trade(spark, sf_dir).edges
    deg = e.groupBy(F.col("src").alias("dst")).agg(F.count(F.lit(1)).alias("n_out"))
    joined = joins.salted_join(e, deg, "dst", joins.hot_keys(e, "dst", 0.002), 8)
    return joined.groupBy("src").agg(F.sum("n_out").alias("two_hops"))


_register("rel_salted_join", _salted, _plain(TRADE, "SELECT a.src, CAST(sum(d.n) AS BIGINT) AS two_hops FROM alle a JOIN (SELECT src, count(*) AS n FROM alle GROUP BY src) d ON a.dst = d.src GROUP BY a.src"))
_register(
    "rel_top_k", lambda s, d: joins.top_k(encode.table(s, d, "orders").select("o_custkey", "o_orderkey", "o_orderstatus"), [F.col("o_orderkey").desc()], 2, ["o_custkey"]),
    "SELECT o_custkey, o_orderkey, o_orderstatus FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_orderkey DESC) AS r FROM orders) WHERE r <= 2",
)


def _spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each event as an interval of up to 39 seconds from its own time on."""
    second = F.expr("timestampdiff(SECOND, TIMESTAMP_NTZ'2000-01-01 00:00:00', CAST(ts AS TIMESTAMP_NTZ))")
    e = encode.table(spark, sf_dir, "events").select(second.alias("lo"), "event_id")
    return order.merge_intervals(e.select("lo", (F.col("lo") + F.col("event_id") % 40).alias("hi")))


_register(
    "rel_merge_intervals", _spans,
    """WITH s AS (SELECT lo, lo + event_id % 40 AS hi FROM (SELECT date_diff('second', TIMESTAMP '2000-01-01', CAST(ts AS TIMESTAMP)) AS lo, event_id FROM events)),
r AS (SELECT *, CASE WHEN lo > max(hi) OVER (ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) THEN 1 ELSE 0 END AS f FROM s),
g AS (SELECT *, sum(f) OVER (ORDER BY lo, hi ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS g FROM r)
SELECT min(lo) AS lo, max(hi) AS hi FROM g GROUP BY g""",
)


def _sessions(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = encode.table(spark, sf_dir, "events").withColumn("t", F.col("ts").cast("timestamp"))
    w = e.groupBy("user_id", F.session_window("t", "6 hours").alias("w")).agg(F.count(F.lit(1)).alias("n"))
    return w.groupBy("user_id").agg(F.count(F.lit(1)).alias("sessions"), F.max("n").alias("longest"))


_register(
    "rel_sessions", _sessions,
    """WITH g AS (SELECT user_id, ts, CASE WHEN ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts) + INTERVAL 6 HOUR THEN 1 ELSE 0 END AS f FROM events),
s AS (SELECT user_id, sum(f) OVER (PARTITION BY user_id ORDER BY ts ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW) AS k FROM g),
c AS (SELECT user_id, k, count(*) AS n FROM s GROUP BY 1, 2) SELECT user_id, count(*) AS sessions, max(n) AS longest FROM c GROUP BY 1""",
)
_register(
    "rel_label_rollup", lambda s, d: _label_pairs(s, d),
    _plain(ACTIVITY, """SELECT x.label AS slabel, y.label AS dlabel, count(*) AS n FROM alle JOIN v x ON x.id = src JOIN v y ON y.id = dst GROUP BY ROLLUP (x.label, y.label)"""),
)


def _label_pairs(spark: SparkSession, sf_dir: str) -> DataFrame:
    return iso.labelled(encode.activity(spark, sf_dir)).rollup("slabel", "dlabel").agg(F.count(F.lit(1)).alias("n"))


def _validity(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Each order with the customer's order in whose time (until the next one's date) it falls."""
    o = encode.table(spark, sf_dir, "orders").select("o_custkey", "o_orderkey", "o_orderdate")
    days = o.groupBy("o_custkey", "o_orderdate").agg(F.min("o_orderkey").alias("first_key"))
    until = F.lead("o_orderdate").over(Window.partitionBy("o_custkey").orderBy("o_orderdate"))
    spans = days.select("o_custkey", "first_key", F.col("o_orderdate").alias("valid_from"), until.alias("valid_to"))
    return joins.interval_join(o, spans, ["o_custkey"], "o_orderdate", "valid_from", "valid_to").select("o_orderkey", "first_key")


_register("rel_interval_join", _validity, "SELECT o_orderkey, min(o_orderkey) OVER (PARTITION BY o_custkey, o_orderdate) AS first_key FROM orders")


def _brand_diff(spark: SparkSession, sf_dir: str) -> DataFrame:
    part = encode.table(spark, sf_dir, "part").select("p_partkey", "p_brand", "p_size")
    old = part.where("p_size <= 35").select("p_partkey", "p_brand")
    new = part.where("p_size >= 15").select("p_partkey", F.when(F.col("p_size") % 5 == 0, F.lit("none")).otherwise(F.col("p_brand")).alias("p_brand"))
    found = joins.full_diff(old, new, ["p_partkey"])
    return found.select("p_partkey", "kind", F.col("before.p_brand").alias("was"), F.col("after.p_brand").alias("now"))


_register(
    "rel_full_diff", _brand_diff,
    """WITH o AS (SELECT p_partkey, p_brand FROM part WHERE p_size <= 35),
n AS (SELECT p_partkey, CASE WHEN p_size % 5 = 0 THEN 'none' ELSE p_brand END AS p_brand FROM part WHERE p_size >= 15)
SELECT p_partkey, CASE WHEN o.p_brand IS NULL THEN 'add' WHEN n.p_brand IS NULL THEN 'remove' ELSE 'replace' END AS kind, o.p_brand AS was, n.p_brand AS now
FROM o FULL JOIN n USING (p_partkey) WHERE o.p_brand IS DISTINCT FROM n.p_brand""",
)


def _gaps(spark: SparkSession, sf_dir: str) -> DataFrame:
    e = encode.table(spark, sf_dir, "events").select("user_id", "event_id")

    def longest(group: pd.DataFrame) -> pd.DataFrame:
        ids = group["event_id"].sort_values()
        return pd.DataFrame({"user_id": group["user_id"].iloc[:1], "gap": [int(ids.diff().max()) if len(ids) > 1 else 0]})

    return joins.grouped_kernel(e, "user_id", longest, "user_id long, gap long", 1_000_000)


_register("rel_grouped_kernel", _gaps, "SELECT user_id, coalesce(max(g), 0) AS gap FROM (SELECT user_id, event_id - lag(event_id) OVER (PARTITION BY user_id ORDER BY event_id) AS g FROM events) GROUP BY 1")


def _one_hop(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _activity(spark, sf_dir)
    start = g.vertices.where(F.col("label").isin(*KEYWORDS)).select(F.col("id").alias("dst"), F.col("label").alias("kw"), F.lit(0).alias("dist"))
    return joins.relax(start, g.edges, "dst", "src", ["kw"]).select(F.col("dst").alias("node"), "kw", "dist")


_register("rel_relax", _one_hop, _plain(ACTIVITY, f"SELECT DISTINCT src AS node, label AS kw, 1 AS dist FROM alle JOIN v ON v.id = dst WHERE label IN {KEYWORDS}"))


def _registered(spark: SparkSession, sf_dir: str) -> Graph:
    g = _activity(spark, sf_dir)
    sqlfn.register(spark, g)
    return g


#: An expression for each pair of labels x, y that an edge joins.
NFA_SHAPE = "{x}.({y}.error+{x})*.{y}"


def _sql_nfa(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The automata of the expressions that the edges' labels give, with how many edges have them."""
    _registered(spark, sf_dir)
    text = NFA_SHAPE.replace("{x}", "', x, '").replace("{y}", "', y, '")
    return spark.sql(f"""
        WITH p AS (SELECT a.label AS x, b.label AS y, count(*) AS edges FROM g_edges JOIN g_vertices a ON a.id = src JOIN g_vertices b ON b.id = dst GROUP BY 1, 2)
        SELECT p.x, p.y, p.edges, t.s, t.label, t.t, t.is_final FROM p, LATERAL rpq_transitions(concat('{text}')) t""")


_nfa_rows = ", ".join(
    f"('{x}', '{y}', {a}, '{label}', {b}, {b in nfa.finals})"
    for x in encode.EVENT_CODES for y in encode.EVENT_CODES for nfa in [build_nfa(NFA_SHAPE.format(x=x, y=y))] for a, label, b in nfa.transitions
)
_register("rpq_nfa", _sql_nfa, _plain(ACTIVITY, f"""SELECT n.x, n.y, p.edges, n.s, n.label, n.t, n.is_final FROM (VALUES {_nfa_rows}) n(x, y, s, label, t, is_final)
JOIN (SELECT a.label AS x, b.label AS y, count(*) AS edges FROM alle JOIN v a ON a.id = src JOIN v b ON b.id = dst GROUP BY 1, 2) p ON p.x = n.x AND p.y = n.y"""))


def _sql_kws(spark: SparkSession, sf_dir: str) -> DataFrame:
    _registered(spark, sf_dir)
    return sqlfn.kws_sql(spark, KEYWORDS, 2)


_register("sql_kws", _sql_kws, _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_all))


def _sql_paths(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The edges of all matches' paths, unrolled by the table function, with how many paths use them."""
    kws.matches(_kws_on(_registered(spark, sf_dir))).createOrReplaceTempView("g_matches")
    return spark.sql("SELECT p.src, p.dst, count(*) AS n FROM g_matches m, LATERAL unroll_path(m.root, m.path) p GROUP BY p.src, p.dst")


_register("sql_unroll_path", _sql_paths, _with(ACTIVITY, "SELECT c.loc AS src, n.next AS dst, count(*) AS n FROM ch c JOIN kn n ON n.node = c.loc AND n.kw = c.kw WHERE c.d > 0 GROUP BY 1, 2", more=_kws_all + _kws_trees))


def _sql_words(spark: SparkSession, sf_dir: str) -> DataFrame:
    g = _registered(spark, sf_dir)
    e = iso.labelled(g).select("src", "dst", F.array("slabel", "dlabel").alias("w"))
    return e.where(F.expr("word_in_language(w, '(view+click).(purchase+error)')")).select("src", "dst")


_register("sql_word_in_language", _sql_words, _plain(ACTIVITY, "SELECT src, dst FROM alle JOIN v x ON x.id = src JOIN v y ON y.id = dst WHERE x.label IN ('view', 'click') AND y.label IN ('purchase', 'error')"))


def _sql_lowlinks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Members of components with an edge inside, numbered by the table function; one root each."""
    g = _registered(spark, sf_dir)
    state = scc.batch(g)
    scc.classify(state.comp, g.edges).where("csrc = cdst").select(F.col("csrc").alias("comp"), "src", "dst").createOrReplaceTempView("g_inside")
    return spark.sql("SELECT comp, count(*) AS members, sum(CASE WHEN num = low THEN 1 ELSE 0 END) AS roots FROM lowlinks(TABLE(SELECT comp, src, dst FROM g_inside) PARTITION BY comp) GROUP BY comp")


_register("sql_lowlinks", _sql_lowlinks, _with(ACTIVITY, "SELECT comp, count(*) AS members, CAST(1 AS BIGINT) AS roots FROM c GROUP BY comp HAVING count(*) > 1", more=_scc_all))


def _sql_canonical(spark: SparkSession, sf_dir: str) -> DataFrame:
    sqlfn.register(spark)
    maps = iso.batch(_stored(encode.similarity(spark, sf_dir)), P3).maps
    pairs = F.array(*[F.struct(F.col(a).alias("s"), F.col(b).alias("t")) for a, b in P3.edges])
    return maps.select(pairs.alias("e")).select(F.expr("canonical_match(e)").alias("match_key")).groupBy("match_key").agg(F.count(F.lit(1)).alias("maps"))


_register("sql_canonical_match", _sql_canonical, _with(SIMILARITY, "SELECT match_key, count(*) AS maps FROM m_k GROUP BY 1", more=_iso_sql("alle", "m", P3)))


def _stream_final(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keyword search after a stream has brought all events as updates of an empty graph."""
    held = f"{shared_dir(spark).rstrip('/')}/stream-{uuid.uuid4().hex}"
    encode.table(spark, sf_dir, "events").write.parquet(f"{held}/in")
    g = Graph(vertices_of(spark, []), edges_of(spark, []))
    state = _kws_on(g)
    keeper = maintain.Maintainer(state, maintain.state_store(spark, f"{held}/state", state, 4))
    maintain.maintain(maintain.steps(maintain.event_stream(spark, f"{held}/in", 1000, "400 days")), keeper, f"{held}/check").awaitTermination()
    return keeper.state.answers()


_register("stream_activity_final", _stream_final, _with(ACTIVITY, "SELECT root, total FROM k", more=_kws_sql("alle", "k", KEYWORDS, 2, f"SELECT id, label, 0 FROM v WHERE label IN {KEYWORDS} AND id IN (SELECT src FROM alle UNION SELECT dst FROM alle)")))


def _induced(spark: SparkSession, sf_dir: str) -> DataFrame:
    base, delta = _split(spark, sf_dir, encoding=encode.similarity)
    return iso.apply(iso.batch(base, P3, induced=True), delta)[0].answers()


_free = [(a, b) for a in P3.labels for b in P3.labels if (a, b) not in P3.edges]
_register(
    "iso_induced_apply", _induced,
    _with(SIMILARITY, f"SELECT {_p3} FROM m WHERE " + " AND ".join(f"NOT EXISTS (SELECT 1 FROM e WHERE e.src = m.{a} AND e.dst = m.{b})" for a, b in _free), more=_iso_sql("e", "m", P3)),
)


def queries() -> dict[str, Query]:
    return dict(_queries)


def oracle_sql() -> dict[str, str]:
    return dict(_oracles)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Keyword search kept up to date under a batch: the change of its answer."""
    return _queries["kws_delta"](spark, sf_dir)
