"""Similarity graphs of any number of vectors."""

from graphkeep.sources import encode


def test_blocks_give_the_same_edges(spark, sf_dir, listed):
    whole = listed(encode.similarity(spark, sf_dir).edges)
    assert listed(encode.similarity(spark, sf_dir, block_rows=60).edges) == whole
    assert len(whole) == 3 * encode.table(spark, sf_dir, "embeddings").where("embedding IS NOT NULL").count()


def test_more_vectors_than_one_task_took(spark, tmp_path):
    """50 001 vectors on 50 001 directions of a half circle: the nearest lie side by side."""
    n = 50_001
    v = spark.range(n).selectExpr("id AS vec_id", f"array(cast(cos(pi() * id / {n}) AS float), cast(sin(pi() * id / {n}) AS float)) AS embedding", "0 AS label")
    v.write.parquet(str(tmp_path / "embeddings.parquet"))
    g = encode.similarity(spark, str(tmp_path))
    assert g.vertices.count() == n
