"""Exact top-k inner products by best-first search in M-trees.

Vectors are lifted onto a sphere by one more coordinate, which makes the largest inner products
the smallest distances. A tree's page holds metric entries: a pivot with its covering radius and
its distance to the page's own pivot, or at the leaves the vectors with their distances to it. A
search takes the page with the least possible distance next; the triangle inequality with the
stored distances rules entries out before their own distance is computed.

Candidates are dealt by a hash into blocks of about BLOCK_ROWS vectors and queries into sets of
about QUERY_ROWS; each pair of a block and a set is a cell with its own tree and bounded memory.
Results of a query's cells are merged by rank. The stated set of queries meets every candidate.

Defined results: vectors that are null or hold null, NaN or infinite components take no part;
vectors of unequal lengths compare as if padded with zeros; ties go to the smaller vec_id; each
row is a query of its own, so a repeated vec_id has ranks 1 to k for each of its rows, and only
the query's own row is no candidate for it: other rows of its vec_id are, equal ones too; a null
vec_id takes no part; with fewer than k candidates all are returned, of an empty table none;
products beyond 2**53 aren't exact.
"""

from __future__ import annotations

import heapq
import itertools
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from graphkeep.llm.common import table, written

SCALE = 256
K = 5
QUERY_MODULUS = 50
PAGE = 512
BLOCK_ROWS = 8192
QUERY_ROWS = 65536
#: Bounds are compared with this slack, so that rounding never rules out a tie.
SLACK = 1e-6


@dataclass
class Page:
    """Entries of one page. to_parent: distances of the entries to the page's pivot."""

    to_parent: np.ndarray
    points: np.ndarray  # pivots of children, or the vectors themselves
    radii: np.ndarray | None = None
    children: list["Page"] | None = None
    rows: np.ndarray | None = None  # leaves only


class MTree:
    def __init__(self, vectors: np.ndarray, ids: np.ndarray, page: int = PAGE):
        """vectors: (n, d) whole numbers as float64."""
        self.ids, self.vectors, self.page = ids, vectors, page
        self.square = np.einsum("ij,ij->i", vectors, vectors)
        self.top = float(self.square.max(initial=0.0))
        self.lifted = np.c_[vectors, np.sqrt(self.top - self.square)]
        self.computed = 0
        self.root = self._build(np.arange(len(ids)), np.zeros(self.lifted.shape[1])) if len(ids) else None

    def _build(self, rows: np.ndarray, pivot: np.ndarray) -> Page:
        points = self.lifted[rows]
        if len(rows) <= self.page:
            return Page(np.linalg.norm(points - pivot, axis=1), points, rows=rows)
        # Pivots far from each other, found greedily; every vector joins its nearest one.
        fan = min(16, -(-len(rows) // self.page) + 1)
        chosen = [int(np.linalg.norm(points - pivot, axis=1).argmax())]
        near = np.linalg.norm(points - points[chosen[0]], axis=1)
        owner = np.zeros(len(rows), np.int64)
        while len(chosen) < fan and near.max() > 0:
            chosen.append(int(near.argmax()))
            d = np.linalg.norm(points - points[chosen[-1]], axis=1)
            owner[d < near] = len(chosen) - 1
            near = np.minimum(near, d)
        if len(chosen) == 1:  # all alike: cut into equal parts
            owner = np.arange(len(rows)) * fan // len(rows)
            chosen = chosen * fan
        pivots, radii, children = [], [], []
        for part in range(len(chosen)):
            inside = owner == part
            if inside.any():
                centre = points[inside].mean(axis=0)
                pivots.append(centre)
                radii.append(float(np.linalg.norm(points[inside] - centre, axis=1).max()))
                children.append(self._build(rows[inside], centre))
        pivots = np.array(pivots)
        return Page(np.linalg.norm(pivots - pivot, axis=1), pivots, np.array(radii), children)

    def own(self, query: np.ndarray, query_id: int) -> int | None:
        """The place of one row that has the query's id and vector, if there is any."""
        same = np.flatnonzero(self.ids == query_id)
        same = same[(self.vectors[same] == query).all(axis=1)]
        return int(same[0]) if len(same) else None

    def nearest(self, query: np.ndarray, k: int, skip: int | None = None) -> list[tuple[int, int]]:
        """The k best (score, id), highest score first, smaller id first among equals; skip: the place
        of a row that is no candidate."""
        if self.root is None:
            return []
        q = np.r_[query, 0.0]
        reach = float(query @ query) + self.top
        best_score, best_id = np.zeros(0), np.zeros(0, np.int64)
        bound = np.inf
        order = itertools.count()
        heap = [(0.0, next(order), self.root, float(np.sqrt(query @ query)))]
        while heap:
            least, _, page, to_pivot = heapq.heappop(heap)
            if least > bound:
                break
            apart = np.abs(to_pivot - page.to_parent)
            if page.children is None:
                at = np.flatnonzero(apart <= bound)
                self.computed += len(at)
                rows = page.rows[at]
                if skip is not None:
                    rows = rows[rows != skip]
                score, ids = self.vectors[rows] @ query, self.ids[rows]
                score, ids = np.r_[best_score, score], np.r_[best_id, ids]
                top = np.lexsort((ids, -score))[:k]
                best_score, best_id = score[top], ids[top]
                if len(top) == k:
                    bound = np.sqrt(max(reach - 2 * best_score[-1], 0.0)) + SLACK * (1 + np.sqrt(reach))
            else:
                at = np.flatnonzero(apart - page.radii <= bound)
                self.computed += len(at)
                d = np.linalg.norm(page.points[at] - q, axis=1)
                for i, dist in zip(at.tolist(), d.tolist()):
                    lower = max(0.0, dist - page.radii[i])
                    if lower <= bound:
                        heapq.heappush(heap, (lower, next(order), page.children[i], dist))
        return list(zip(best_score.astype(np.int64).tolist(), best_id.tolist()))


def _matrix(column: pd.Series, width: int | None = None) -> np.ndarray:
    """Rows of whole numbers floor(SCALE * x), padded with zeros to one width."""
    width = max((len(x) for x in column), default=0) if width is None else width
    out = np.zeros((len(column), width))
    for i, x in enumerate(column):
        n = min(len(x), width)
        out[i, :n] = np.floor(SCALE * np.asarray(x[:n], np.float64))
    return out


def _cell(k: int):
    def run(candidates: pd.DataFrame, queries: pd.DataFrame) -> pd.DataFrame:
        found = []
        if len(candidates) and len(queries):
            # A component that only one side has adds nothing to an inner product.
            width = max(len(x) for x in candidates["embedding"])
            tree = MTree(_matrix(candidates["embedding"], width), candidates["vec_id"].to_numpy(np.int64))
            longer = queries["embedding"].map(len).to_numpy() > width
            wanted = _matrix(queries["embedding"], width)
            for row, query_id, q, cut in zip(queries["query_row"].tolist(), queries["vec_id"].tolist(), wanted, longer):
                skip = None if cut else tree.own(q, query_id)
                found += [(row, query_id, vec_id, score) for score, vec_id in tree.nearest(q, k, skip)]
        return pd.DataFrame(found, columns=["query_row", "query_id", "vec_id", "score"]).astype("int64")

    return run


def usable(vectors: DataFrame) -> DataFrame:
    bad = F.exists("embedding", lambda x: x.isNull() | F.isnan(x) | (F.abs(x) == float("inf")))
    return vectors.select("vec_id", "embedding").where(F.col("vec_id").isNotNull() & F.col("embedding").isNotNull() & ~bad)


def search(
    vectors: DataFrame, queries: DataFrame, k: int = K, block_rows: int = BLOCK_ROWS, query_rows: int = QUERY_ROWS
) -> DataFrame:
    """(query_id, rank, vec_id, score): the k highest inner products of each query, its own row excluded.

    Rows of one vec_id lie in one block, so of the rows that equal the query one is left out there.
    """
    left = usable(vectors)
    right = written(usable(queries).withColumn("query_row", F.monotonically_increasing_id()), "queries")
    blocks = max(1, -(-left.count() // block_rows))
    sets = max(1, -(-right.count() // query_rows))
    deal = lambda key, n: F.pmod(F.xxhash64(key), F.lit(n).cast("bigint"))
    every = lambda n: F.explode(F.sequence(F.lit(0).cast("bigint"), F.lit(n - 1).cast("bigint")))
    a = left.withColumn("block", deal("vec_id", blocks)).withColumn("part", every(sets))
    b = right.withColumn("part", deal("query_row", sets)).withColumn("block", every(blocks))
    cells = a.groupBy("block", "part").cogroup(b.groupBy("block", "part"))
    found = cells.applyInPandas(_cell(k), "query_row long, query_id long, vec_id long, score long")
    rank = F.row_number().over(Window.partitionBy("query_row").orderBy(F.desc("score"), "vec_id"))
    return found.withColumn("rank", rank).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    vectors = table(spark, sf_dir, "embeddings")
    return search(vectors, vectors.where(F.col("vec_id") % QUERY_MODULUS == 0))


#: The query, for DuckDB.
SQL = """
WITH v AS (
  SELECT row_number() OVER () AS row, vec_id, list_transform(embedding, lambda x: floor(256.0::DOUBLE * x::DOUBLE)) AS q FROM embeddings
  WHERE embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0),
s AS (
  SELECT a.row, a.vec_id AS query_id, b.vec_id, CAST(list_dot_product(a.q, b.q) AS BIGINT) AS score
  FROM v a JOIN v b ON a.row <> b.row WHERE a.vec_id % 50 = 0),
r AS (SELECT *, CAST(row_number() OVER (PARTITION BY row ORDER BY score DESC, vec_id) AS INTEGER) AS rank FROM s)
SELECT query_id, rank, vec_id, score FROM r WHERE rank <= 5
"""
