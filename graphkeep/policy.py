"""Choosing between incremental maintenance and recomputation."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from graphkeep import delta as deltas
from graphkeep.model import Delta
from graphkeep.operators import iso, kws, rpq, scc

#: Shares of the graph from which recomputation is expected to win; calibrate() measures own ones.
CROSSOVER = {"kws": 0.30, "rpq": 0.35, "scc": 0.25, "iso": 0.25}
CLASSES = {kws.KwsState: ("kws", kws, ["root"]), rpq.RpqState: ("rpq", rpq, ["u", "v"]), scc.SccState: ("scc", scc, ["id"]), iso.IsoState: ("iso", iso, ["match_key"])}


def recompute(state, delta: Delta):
    """A batch run on the updated graph, and the change of the answer."""
    name, module, keys = CLASSES[type(state)]
    graph = deltas.apply_edges(state.graph, delta)
    if name == "kws":
        new = kws.batch(graph, state.query)
    elif name == "rpq":
        new = rpq.batch(graph, state.regex, state.sources)
    elif name == "scc":
        new = scc.batch(graph)
    else:
        new = iso.batch(graph, state.pattern)
    return new, deltas.diff(state.answers(), new.answers(), keys)


def maintain(state, delta: Delta, policy: str = "auto", share: float | None = None):
    """(new state, change). policy: "incremental", "recompute", or "auto", which recomputes where the
    batch is a larger share of the graph than the class's crossover."""
    name, module, _ = CLASSES[type(state)]
    if policy == "auto":
        sizes = state.graph.edges.agg(F.count(F.lit(1)).alias("n")).union(delta.inserts.union(delta.deletes).agg(F.count(F.lit(1))))
        whole, part = [r.n for r in sizes.collect()]
        limit = CROSSOVER[name] if share is None else share
        policy = "recompute" if part > limit * max(whole, 1) else "incremental"
    return recompute(state, delta) if policy == "recompute" else module.apply(state, delta)


def crossover(results: DataFrame) -> DataFrame:
    """(class, share) from results (class, share, engine, sec): the least share at which batch is no slower."""
    wide = results.groupBy("class", "share").pivot("engine", ["incremental", "batch"]).agg(F.avg("sec"))
    return wide.where("batch <= incremental").groupBy("class").agg(F.min("share").alias("share"))
