import corpus_pipeline
import pytest
from graphkeep.llm import decontamination, quality, secret_scan, simhash
from graphkeep.llm.common import table
from tests.llm.test_near_copies import least_of_groups

SF = "/root/testdata/sf0.01"


@pytest.fixture(scope="module")
def stages(spark):
    docs, out = table(spark, SF, "documents"), []
    for name, stage in corpus_pipeline.STAGES:
        after = corpus_pipeline.written(stage(spark, docs, SF), name)
        out.append((name, docs, after))
        docs = after
    return out


def test_stages_keep_columns_and_take_effect(stages):
    assert [n for n, _, _ in stages] == ["quality_classifier", "simhash_near_dedup", "benchmark_decontamination", "secret_scan", "source_mixing"]
    for _, before, after in stages[:-1]:
        assert after.columns == before.columns
    for _, before, after in stages[:3]:
        assert 0.5 * before.count() < after.count() < before.count()


def test_quality_keeps_good_documents(spark, stages):
    _, _, after = stages[0]
    labels = {r.doc_id: r.quality for r in table(spark, SF, "labels").collect()}
    kept = {r.doc_id for r in after.select("doc_id").collect()}
    good = [i for i, y in labels.items() if y == 1]
    bad = [i for i, y in labels.items() if y == 0]
    assert sum(i in kept for i in good) >= 0.97 * len(good) and sum(i in kept for i in bad) <= 0.1 * len(bad)


def test_one_of_each_group_stays(stages):
    """Groups by comparing all pairs: fingerprints within 4 bits, or five-word shingles at 0.8."""
    _, before, after = stages[1]
    rows = before.select("doc_id", "text").collect()
    assert sorted(r.doc_id for r in after.select("doc_id").collect()) == sorted(least_of_groups(rows)[0])


def test_no_item_and_no_secret_is_left(spark, stages):
    items = table(spark, SF, "benchmark")
    assert decontamination.find(stages[2][2], items).count() == 0
    report = secret_scan.report(stages[3][2]).where("spans <> ''")
    assert report.count() == 0
    assert stages[3][1].count() == stages[3][2].count()


def test_run(spark):
    assert quality.MAX_TRAIN and corpus_pipeline.run(spark, "/root/testdata/sf0.001").count() > 100


def test_run_on_awkward_tables(spark, tmp_path):
    """Nulls, repeated ids, empty texts and clashing columns run through every stage; so do no rows at all."""
    docs = table(spark, "/root/testdata/sf0.001", "documents")
    odd = [(None, None, None, None, None), (None, "", "en", "s", 0), (5, " \t", "en", None, 2), (5, "x " * 50000, "en", "s", 100000), (5, "x " * 50000, "en", "s", 100000)]
    odd = docs.unionByName(spark.createDataFrame(odd, docs.schema)).withColumn("key", docs["text"].substr(1, 3)).withColumn("mix_copy", docs["lang"])
    for name in ("labels", "benchmark"):
        table(spark, "/root/testdata/sf0.001", name).write.parquet(f"{tmp_path}/{name}.parquet")
    odd.write.parquet(f"{tmp_path}/documents.parquet")
    before = table(spark, str(tmp_path), "documents")
    for name, stage in corpus_pipeline.STAGES[:-1]:
        after = corpus_pipeline.written(stage(spark, before, str(tmp_path)), name)
        assert after.columns == before.columns and 0 < after.count() <= before.count(), name
        assert stage(spark, before.limit(0), str(tmp_path)).collect() == [], name
        before = after
    assert corpus_pipeline.mix_sources(spark, before.limit(0), str(tmp_path)).collect() == []
    assert corpus_pipeline.run(spark, str(tmp_path)).count() > 100
