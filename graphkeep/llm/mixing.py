"""Mixes sources to target weights by a splitting tree over exact block quotas.

DataFrame functions only. Documents of a source are dealt by a hash into blocks (256 of them, or
more for sources of more documents), which is a random permutation of disjoint blocks. A source's target, over its size, is the number of times
its words are taken: whole epochs take every block, the rest takes blocks in permuted order and
cuts the last one between two documents. Every taken block copy is a ticket; a binary tree
splits each source's exact number of tickets among the output shards, at each node by ranking
its tickets in hash order and giving the first half to the left, which draws the left side's
composition from the multivariate hypergeometric distribution. A hash then orders each shard.

Only block totals (a row for each block of a source) are ever ranked together; documents are ranked
in the one block per source that the target cuts. How many blocks there are changes the shards that
copies go to, not how often a document is taken. The hash covers id and text, so reruns agree, and rows
that are equal in both get interchangeable decisions.

Defined results: a null or blank text has size 0 and is taken 0 words (but keeps its copies);
a null source is a source of its own, the last; a source without words has target 0; an empty
table gives an empty result; repeated rows are mixed one by one; other columns are kept by mix().
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from graphkeep.llm.common import written

WORD = r"[^\x20\x09-\x0D]+"
#: The weights that sources take in turn, and how often a source may be repeated.
WEIGHTS = (1.0, 2.0, 3.0)
MAX_EPOCHS = 3
TREE_LEVELS = 3
BROADCAST_ROWS = 1 << 16
#: Documents of a source that a block holds on average at most, as long as its name has few enough digits.
BLOCK_DOCUMENTS = 1 << 16
BLOCK_DIGITS = (2, 3, 4)


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD)), F.lit(0)).cast("bigint")


def _key() -> Column:
    """32 hexadecimal digits that permute the documents; the first few name the block."""
    return F.md5(
        F.concat(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(":"), F.coalesce("text", F.lit("")))
    )


def sizes(docs: DataFrame) -> DataFrame:
    """(doc_id, source, size, mix_key, mix_block) of each document, written once."""
    key = docs.select("doc_id", "source", word_count(F.col("text")).alias("size"), _key().alias("mix_key"))
    kept = written(key, "mix-sizes")
    return kept.withColumn("mix_block", F.substring("mix_key", 1, block_digits(kept)))


def block_digits(measured: DataFrame) -> int:
    """Digits of a block's name, 16 blocks to the power of it, by the largest source's documents."""
    most = measured.groupBy("source").agg(F.count(F.lit(1)).alias("n")).agg(F.max("n")).first()[0] or 0
    return next((d for d in BLOCK_DIGITS if most <= BLOCK_DOCUMENTS * 16**d), BLOCK_DIGITS[-1])


def targets(measured: DataFrame) -> DataFrame:
    """(source, source_size, weight, target): weights share all words, no source above its cap.

    Capping and resharing by weight ends where every uncapped source gets the same number of
    words per unit of weight; sources in order of cap over weight reach their caps first.
    """
    per = measured.groupBy("source").agg(F.sum("size").alias("source_size"))
    order = Window.orderBy(F.col("source").asc_nulls_last())
    turn = (F.row_number().over(order) - 1) % len(WEIGHTS)
    per = per.withColumn("weight", F.element_at(F.array(*[F.lit(w) for w in WEIGHTS]), turn + 1))
    cap = (F.col("source_size") * MAX_EPOCHS).cast("double")
    per = per.withColumn("cap", cap).withColumn("reach", F.col("cap") / F.col("weight"))
    by_reach = Window.orderBy("reach", F.col("source").asc_nulls_last())
    before = by_reach.rowsBetween(Window.unboundedPreceding, -1)
    every = by_reach.rowsBetween(Window.unboundedPreceding, Window.unboundedFollowing)
    left = F.sum("source_size").over(every).cast("double") - F.coalesce(F.sum("cap").over(before), F.lit(0.0))
    weight_left = F.sum("weight").over(every) - F.coalesce(F.sum("weight").over(before), F.lit(0.0))
    per = per.withColumn("level", left / weight_left)
    # The first source in this order whose cap lies above the level fixes the level for the rest.
    fixed = F.min(F.when(F.col("level") < F.col("reach"), F.struct("reach", "level"))).over(every)["level"]
    return per.withColumn("fixed", fixed).select(
        "source",
        F.coalesce("source_size", F.lit(0)).alias("source_size"),
        "weight",
        F.when(F.col("fixed").isNull() | (F.col("reach") <= F.col("fixed")), F.col("cap"))
        .otherwise(F.col("weight") * F.col("fixed"))
        .alias("target"),
    )


def plan(measured: DataFrame, levels: int = TREE_LEVELS) -> DataFrame:
    """One row for each block of a source: the source's figures, its epochs, planned_shards (one for
    each copy of the block) and, where the target cuts the block's extra copy, the last key taken.
    """
    aims = targets(measured).withColumnRenamed("source", "a_source")
    blocks = measured.groupBy("source", "mix_block").agg(F.sum("size").alias("block_size"))
    blocks = blocks.join(aims, F.col("source").eqNullSafe(F.col("a_source"))).drop("a_source")
    epochs = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0)
    up_to = Window.partitionBy("source").orderBy("mix_block")
    upper = F.sum("block_size").over(up_to)
    blocks = (
        blocks.withColumn("epochs", epochs.cast("bigint"))
        .withColumn("rest", F.col("target") - F.col("epochs") * F.col("source_size"))
        .withColumn("upper", upper)
        .withColumn("cut", F.col("rest") - (F.col("upper") - F.col("block_size")))
    )
    # 1 where the extra copy takes a part of the block at least; a part of none is cut to nothing later.
    extra = F.when(F.col("cut") > 0, 1).otherwise(0)
    is_cut = (F.col("cut") > 0) & (F.col("cut") < F.col("block_size"))
    blocks = blocks.withColumn("copies", F.col("epochs") + extra).withColumn("cut", F.when(is_cut, F.col("cut")))
    tickets = blocks.where("copies > 0").select(
        "source", "mix_block", F.explode(F.sequence(F.lit(1).cast("bigint"), F.col("copies"))).alias("copy")
    )
    dealt = tickets.withColumn("shard", F.lit(0))
    for level in range(levels):
        mix = F.md5(F.concat_ws(":", F.lit(str(level)), F.coalesce("source", F.lit("\u0001")), "mix_block", F.col("copy").cast("string")))
        node = Window.partitionBy("shard")
        rank = F.row_number().over(node.orderBy(mix, "source", "mix_block", "copy"))
        half = F.count(F.lit(1)).over(node) / 2
        dealt = dealt.withColumn("shard", F.col("shard") * 2 + F.when(rank <= half, 0).otherwise(1))
    shards = dealt.groupBy(F.col("source").alias("s_source"), F.col("mix_block").alias("s_block")).agg(
        F.transform(F.array_sort(F.collect_list(F.struct("copy", "shard"))), lambda t: t["shard"]).alias("shards")
    )
    cut_blocks = blocks.where("cut IS NOT NULL").select(
        F.col("source").alias("c_source"), F.col("mix_block").alias("c_block"), F.col("cut").alias("c_cut")
    )
    keys = (
        measured.join(cut_blocks, _same("c_source", "c_block"))
        .groupBy("c_source", "c_block", "c_cut", "mix_key")
        .agg(F.sum("size").alias("size"))
    )
    within = Window.partitionBy("c_source", "c_block").orderBy("mix_key")
    middle = F.sum("size").over(within) - F.col("size") / 2.0
    ends = (
        keys.withColumn("middle", middle)
        .where("middle <= c_cut")
        .groupBy(F.col("c_source").alias("e_source"), F.col("c_block").alias("e_block"))
        .agg(F.max("mix_key").alias("last_key"))
    )
    planned = (
        blocks.join(shards, _same("s_source", "s_block"), "left")
        .join(ends, _same("e_source", "e_block"), "left")
        .select(
            F.col("source").alias("p_source"),
            F.col("mix_block").alias("p_block"),
            "source_size",
            "target",
            F.col("epochs").cast("int").alias("epochs"),
            F.when(F.col("cut").isNotNull(), F.coalesce("last_key", F.lit(""))).alias("last_key"),
            F.coalesce("shards", F.array().cast("array<int>")).alias("planned_shards"),
        )
    )
    return written(planned, "mix-plan")


def _same(source: str, block: str) -> Column:
    return F.col("source").eqNullSafe(F.col(source)) & (F.col("mix_block") == F.col(block))


def _decided(keyed: DataFrame, planned: DataFrame) -> DataFrame:
    """keyed (with source, mix_key, mix_block) with its source's figures and mix_shards, the shard
    of each copy that is taken. The plan is broadcast only if its rows have been counted."""
    small = planned.count() <= BROADCAST_ROWS
    joined = keyed.join(F.broadcast(planned) if small else planned, _same("p_source", "p_block"))
    left_out = F.col("mix_key") > F.col("last_key")
    chosen = F.when(F.coalesce(left_out, F.lit(False)), F.slice("planned_shards", F.lit(1), F.col("epochs")))
    return joined.withColumn("mix_shards", chosen.otherwise(F.col("planned_shards"))).drop(
        "p_source", "p_block", "last_key", "planned_shards", "epochs"
    )


def report(docs: DataFrame) -> DataFrame:
    """One row for each document: its size, its source's size and target, and the words taken."""
    measured = sizes(docs.select("doc_id", "text", "source"))
    return _decided(measured, plan(measured)).select(
        "doc_id",
        "size",
        "source_size",
        "target",
        (F.col("size") * F.size("mix_shards")).cast("bigint").alias("taken"),
    )


def mix(docs: DataFrame, levels: int = TREE_LEVELS) -> DataFrame:
    """The mix itself: docs with one row for each copy taken, with mix_shard (0 to 2 ** levels - 1),
    mix_copy (from 1) and mix_order, the key that orders a shard; such columns of docs are replaced.

    Texts aren't shuffled here; write with partitionBy("mix_shard"), sorted by mix_order within.
    """
    measured = sizes(docs.select("doc_id", "text", "source"))
    planned = plan(measured, levels)
    kept = [F.col(f"`{c}`") for c in docs.columns if c not in ("mix_shard", "mix_copy", "mix_order")]
    keyed = docs.select(
        F.struct(*kept).alias("mix_row"), "source", _key().alias("mix_key")
    ).withColumn("mix_block", F.substring("mix_key", 1, block_digits(measured)))
    copies = _decided(keyed, planned).select("mix_row", "mix_key", F.posexplode("mix_shards").alias("mix_copy", "mix_shard"))
    order = F.md5(F.concat_ws(":", "mix_key", F.col("mix_copy").cast("string")))
    return copies.select("mix_row.*", "mix_shard", (F.col("mix_copy") + 1).alias("mix_copy"), order.alias("mix_order"))


#: The report, for DuckDB.
SQL = r"""
WITH d AS (
  SELECT doc_id, source, CAST(coalesce(len(regexp_extract_all(text, '[^ 	-
]+')), 0) AS BIGINT) AS size,
         md5(concat(coalesce(CAST(doc_id AS VARCHAR), ''), ':', coalesce(text, ''))) AS k
  FROM documents),
s AS (SELECT source, CAST(sum(size) AS BIGINT) AS source_size,
        CAST((row_number() OVER (ORDER BY source NULLS LAST) - 1) % 3 + 1 AS DOUBLE) AS w FROM d GROUP BY source),
c AS (SELECT *, source_size * 3.0::DOUBLE AS cap, source_size * 3.0::DOUBLE / w AS reach FROM s),
v AS (SELECT *, ((SELECT sum(source_size) FROM c)::DOUBLE
          - coalesce(sum(cap) OVER (ORDER BY reach, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0))
        / ((SELECT sum(w) FROM c)
          - coalesce(sum(w) OVER (ORDER BY reach, source NULLS LAST ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)) AS lvl FROM c),
f AS (SELECT arg_min(lvl, reach) AS lvl FROM v WHERE lvl < reach),
t AS (SELECT v.source, source_size, CASE WHEN f.lvl IS NULL OR reach <= f.lvl THEN cap ELSE w * f.lvl END AS target FROM v, f),
k AS (SELECT source, k, sum(size) AS s FROM d GROUP BY source, k),
m AS (SELECT source, k, sum(s) OVER (PARTITION BY source ORDER BY k) - s / 2.0::DOUBLE AS middle FROM k),
e AS (SELECT source, source_size, target,
        CASE WHEN source_size > 0 THEN floor(target / source_size) ELSE 0 END AS epochs FROM t)
SELECT d.doc_id, d.size, e.source_size, e.target,
  CAST(d.size * (e.epochs + CASE WHEN m.middle <= e.target - e.epochs * e.source_size THEN 1 ELSE 0 END) AS BIGINT) AS taken
FROM d JOIN e ON d.source IS NOT DISTINCT FROM e.source
JOIN m ON d.source IS NOT DISTINCT FROM m.source AND d.k = m.k
"""
