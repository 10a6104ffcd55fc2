"""Graph encodings of ordinary tables. Node ids are arithmetic codes, so SQL can rebuild them."""

from __future__ import annotations

import math

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphkeep.model import Graph

#: Fixed codes of the event types in activity graphs.
EVENT_CODES = {"click": 0, "error": 1, "purchase": 2, "signup": 3, "view": 4}
#: The user of a node of an activity graph, as long as the numbers of kinds stay below 1000.
ACTIVITY_OWNER = "{} div 1000"
SIMILAR = 3
#: Vectors in a block of the search for similar ones.
BLOCK_VECTORS = 8192


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _distinct(edges: DataFrame) -> DataFrame:
    return edges.select(F.col("src").cast("bigint"), F.col("dst").cast("bigint")).distinct()


def activity_steps(spark: SparkSession, sf_dir: str) -> DataFrame:
    """(src, dst, ts) of consecutive events of a user, self-loops dropped; repeats stay."""
    e = table(spark, sf_dir, "events").select("event_id", "ts", "user_id", "event_type", "props")
    code = F.lit(None).cast("int")
    for name, c in EVENT_CODES.items():
        code = F.when(F.col("event_type") == name, c).otherwise(code)
    k = F.get_json_object("props", "$.k").cast("bigint")
    node = (F.col("user_id") * 1000 + F.floor(k / 10) * 10 + code).cast("bigint")
    e = e.withColumn("src", node)
    following = Window.partitionBy("user_id").orderBy("ts", "event_id")
    steps = e.select(
        "src", F.lead("src").over(following).alias("dst"), F.lead("ts").over(following).alias("ts"), "event_type", "event_id"
    )
    return steps


def activity(spark: SparkSession, sf_dir: str) -> Graph:
    """Nodes are a user's event kinds, edges lead from each event's to the next event's."""
    steps = activity_steps(spark, sf_dir)
    vertices = steps.select(F.col("src").alias("id"), F.col("event_type").alias("label")).distinct()
    return Graph(vertices, _distinct(steps.where("dst IS NOT NULL AND src <> dst")))


def trade(spark: SparkSession, sf_dir: str) -> Graph:
    """Customers, orders, parts and suppliers; directions depend on order status and return flag."""
    customer, orders = table(spark, sf_dir, "customer"), table(spark, sf_dir, "orders")
    item, part = table(spark, sf_dir, "lineitem"), table(spark, sf_dir, "part")
    supplier, nation = table(spark, sf_dir, "supplier"), table(spark, sf_dir, "nation")

    def code(column: str, kind: int) -> Column:
        return (F.col(column) * 4 + kind).cast("bigint")

    named = supplier.join(nation, supplier["s_nationkey"] == nation["n_nationkey"])
    vertices = (
        customer.select(code("c_custkey", 0).alias("id"), F.col("c_mktsegment").alias("label"))
        .union(orders.select(code("o_orderkey", 1), "o_orderstatus"))
        .union(part.select(code("p_partkey", 2), "p_type"))
        .union(named.select(code("s_suppkey", 3), "n_name"))
    )
    c, o = code("o_custkey", 0), code("o_orderkey", 1)
    lo, lp, ls = code("l_orderkey", 1), code("l_partkey", 2), code("l_suppkey", 3)
    returned = F.col("l_returnflag") == "R"
    edges = (
        orders.select(c.alias("src"), o.alias("dst"))
        .union(orders.where("o_orderstatus = 'F'").select(o, c))
        .union(item.select(F.when(returned, lp).otherwise(lo), F.when(returned, lo).otherwise(lp)))
        .union(item.select(lp, ls))
    )
    return Graph(vertices, _distinct(edges))


def _nearest_in_cell(k: int):
    def run(candidates: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        parts = []
        if len(candidates) and len(queries):
            ids, own = candidates["vec_id"].to_numpy(np.int64), queries["vec_id"].to_numpy(np.int64)
            m, q = (np.array(x["embedding"].tolist(), np.float64) for x in (candidates, queries))
            m, q = (x / np.linalg.norm(x, axis=1, keepdims=True) for x in (m, q))
            for i in range(len(own)):
                s = np.where(ids == own[i], -math.inf, np.round(m @ q[i], 12))
                top = np.lexsort((ids, -s))[:k]
                top = top[ids[top] != own[i]]
                parts.append(pd.DataFrame({"src": own[i], "dst": ids[top], "score": s[top]}))
        return pd.concat(parts) if parts else pd.DataFrame({"src": [], "dst": [], "score": []})

    return run


def similarity(spark: SparkSession, sf_dir: str, k: int = SIMILAR, block_rows: int = BLOCK_VECTORS) -> Graph:
    """Each vector points to its k nearest by cosine, ties (to 12 decimals) to the smaller id.

    Vectors are dealt by a hash into blocks; each pair of blocks is searched on its own and the
    nearest of a vector's blocks are merged by rank, so a task holds two blocks at most.
    """
    v = table(spark, sf_dir, "embeddings").select("vec_id", "embedding", "label").where("embedding IS NOT NULL")
    blocks = max(1, -(-v.count() // block_rows))
    own = F.pmod(F.xxhash64("vec_id"), F.lit(blocks).cast("bigint"))
    every = F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(blocks - 1).cast("bigint")))
    e = v.select("vec_id", "embedding", own.alias("own"))
    a = e.select("vec_id", "embedding", F.col("own").alias("block"), every.alias("part"))
    b = e.select("vec_id", "embedding", F.col("own").alias("part"), every.alias("block"))
    found = a.groupBy("block", "part").cogroup(b.groupBy("block", "part")).applyInPandas(_nearest_in_cell(k), "src long, dst long, score double")
    rank = F.row_number().over(Window.partitionBy("src").orderBy(F.desc("score"), "dst"))
    edges = found.withColumn("r", rank).where(F.col("r") <= k)
    return Graph(v.select(F.col("vec_id").alias("id"), F.col("label").cast("string").alias("label")), _distinct(edges))


def name_code(name: Column) -> Column:
    """A 60-bit code of a node's name, from its MD5 hash."""
    return F.conv(F.substring(F.md5(name), 1, 15), 16, 10).cast("bigint")


HOST = "^[A-Za-z]+://([^/?#:]+)"
HREF = 'href="([^"]*)"'


def web(spark: SparkSession, sf_dir: str) -> Graph:
    """Pages point to their hosts and to the targets of their links."""
    p = table(spark, sf_dir, "pages").select("page_id", "url", "html")
    page = F.concat(F.lit("page:"), F.col("page_id").cast("string"))
    host = F.regexp_extract(F.coalesce("url", F.lit("")), HOST, 1)
    hrefs = p.select(page.alias("p"), F.explode(F.regexp_extract_all("html", F.lit(HREF), F.lit(1))).alias("h"))
    links = p.select(page.alias("p"), F.concat(F.lit("host:"), host).alias("t"), F.lit("host").alias("label")).union(
        hrefs.select("p", F.concat(F.lit("target:"), "h"), "h")
    )
    vertices = links.select(name_code(F.col("p")).alias("id"), F.lit("page").alias("label")).union(
        links.select(name_code(F.col("t")), "label")
    )
    return Graph(vertices.distinct(), _distinct(links.select(name_code(F.col("p")).alias("src"), name_code(F.col("t")).alias("dst"))))


def dialogue(spark: SparkSession, sf_dir: str) -> Graph:
    """Turns of conversations, each pointing to the next; a repeated turn counts once."""
    c = table(spark, sf_dir, "conversations").select("conv_id", "turn", "role").groupBy("conv_id", "turn").agg(F.min("role").alias("role"))
    code = (F.col("conv_id") * 1000 + F.col("turn")).cast("bigint")
    turns = c.select("conv_id", "turn", code.alias("id"), F.col("role").alias("label"))
    later = turns.select("conv_id", (F.col("turn") - 1).alias("turn"), F.col("id").alias("dst"))
    edges = turns.join(later, ["conv_id", "turn"]).select(F.col("id").alias("src"), "dst")
    return Graph(turns.select("id", "label"), _distinct(edges))


#: Words of an item by which documents that may quote it are looked up; shorter items by all of theirs.
HEAD_WORDS = 8


def normalized(text: Column) -> Column:
    """Lower-cased words, runs of letters and digits, each between single blanks."""
    return F.concat(F.lit(" "), F.trim(F.regexp_replace(F.lower(F.coalesce(text, F.lit(""))), r"[^\p{L}\p{N}]+", " ")), F.lit(" "))


def quotes(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, item_id): documents that hold all words of an item, in order and without others between.

    An item's first words are hashed and looked up among the hashes of the documents' runs of as
    many words, a join on equality; whole items are compared only where these agree. Items and
    documents without words take no part, nor do null ids.
    """
    named = items.where("item_id IS NOT NULL").select("item_id", normalized(F.col("text")).alias("item")).where("trim(item) <> ''").distinct()
    words = F.split(F.trim("item"), " ")
    named = named.withColumn("k", F.least(F.size(words), F.lit(HEAD_WORDS))).withColumn("head", F.xxhash64(F.array_join(F.slice(words, F.lit(1), F.col("k")), " "), "k"))
    lengths = sorted(r.k for r in named.select("k").distinct().collect())  # no more than HEAD_WORDS
    texts = docs.where("doc_id IS NOT NULL").select("doc_id", normalized(F.col("text")).alias("norm"))
    own = texts.select("doc_id", F.split(F.trim("norm"), " ").alias("w"))
    none = F.array().cast("array<bigint>")

    def runs(k: int) -> Column:
        hashed = F.transform(F.sequence(F.lit(1), F.size("w") - k + 1), lambda i: F.xxhash64(F.array_join(F.slice("w", i, F.lit(k)), " "), F.lit(k)))
        return F.when(F.size("w") >= k, hashed).otherwise(none)

    heads = own.select("doc_id", F.explode(F.array_distinct(F.concat(*[runs(k) for k in lengths]) if lengths else none)).alias("head"))
    maybe = heads.join(named.select("item_id", "head"), "head").select("doc_id", "item_id").distinct()
    both = maybe.join(named.select("item_id", "item"), "item_id").join(texts, "doc_id")
    return both.where(F.contains("norm", "item")).select("doc_id", "item_id").distinct()


def corpus(spark: SparkSession, sf_dir: str) -> Graph:
    """Documents point to their language, source, exact copies of larger id and the benchmark items they quote.

    Copies form a chain by id, so a large group of copies has one edge less than members.
    """
    d = table(spark, sf_dir, "documents").select("doc_id", "text", "lang", "source")
    marks = table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("quality").alias("q"), F.max("toxic").alias("t"))
    items = table(spark, sf_dir, "benchmark").select("item_id", "text")
    doc = name_code(F.concat(F.lit("doc:"), F.col("doc_id").cast("string")))
    lang = name_code(F.concat(F.lit("lang:"), F.col("lang")))
    source = name_code(F.concat(F.lit("source:"), F.col("source")))
    item = name_code(F.concat(F.lit("item:"), F.col("item_id").cast("string")))
    kind = F.coalesce(F.concat(F.lit("q"), F.col("q").cast("string"), F.lit("t"), F.col("t").cast("string")), F.lit("unmarked"))
    vertices = (
        d.select("doc_id").join(marks, "doc_id", "left").select(doc.alias("id"), kind.alias("label"))
        .union(d.where("lang IS NOT NULL").select(lang, F.lit("lang")))
        .union(d.where("source IS NOT NULL").select(source, F.lit("source")))
        .union(items.select(item, F.lit("item")))
    )
    following = Window.partitionBy("digest").orderBy("doc_id")
    hashed = d.select("doc_id", F.md5("text").alias("digest")).where("digest IS NOT NULL")
    # Only texts that occur again are ordered by id.
    again = hashed.groupBy("digest").agg(F.count(F.lit(1)).alias("n")).where("n > 1").select("digest")
    copies = hashed.join(again, "digest").select("doc_id", F.lead("doc_id").over(following).alias("next_id"))
    twin = name_code(F.concat(F.lit("doc:"), F.col("next_id").cast("string")))
    edges = (
        d.where("lang IS NOT NULL").select(doc.alias("src"), lang.alias("dst"))
        .union(d.where("source IS NOT NULL").select(doc, source))
        .union(copies.where("next_id IS NOT NULL AND next_id <> doc_id").select(doc, twin))
        .union(quotes(d, items).select(doc, item))
    )
    return Graph(vertices.distinct(), _distinct(edges))


def geography(spark: SparkSession, sf_dir: str) -> Graph:
    """The hierarchy customer and supplier, nation, region, from child to parent."""
    region, nation = table(spark, sf_dir, "region"), table(spark, sf_dir, "nation")
    customer, supplier = table(spark, sf_dir, "customer"), table(spark, sf_dir, "supplier")

    def code(column: str, kind: int) -> Column:
        return (F.col(column) * 4 + kind).cast("bigint")

    vertices = (
        region.select(code("r_regionkey", 0).alias("id"), F.lit("region").alias("label"))
        .union(nation.select(code("n_nationkey", 1), F.lit("nation")))
        .union(customer.select(code("c_custkey", 2), F.lit("customer")))
        .union(supplier.select(code("s_suppkey", 3), F.lit("supplier")))
    )
    edges = (
        nation.select(code("n_nationkey", 1).alias("src"), code("n_regionkey", 0).alias("dst"))
        .union(customer.select(code("c_custkey", 2), code("c_nationkey", 1)))
        .union(supplier.select(code("s_suppkey", 3), code("s_nationkey", 1)))
    )
    return Graph(vertices, _distinct(edges))
