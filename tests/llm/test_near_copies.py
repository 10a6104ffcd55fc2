"""The pipeline's near-dedup stage against exact similarities of five-word shingles."""

import numpy as np
from graphkeep.llm import simhash


def shingles(text):
    w = (text or "").encode().lower().split()
    return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))} if w else set()


def jaccard(a, b):
    return len(a & b) / len(a | b) if a | b else 0.0


def test_similar_texts_with_far_fingerprints(spark):
    words = [f"w{i * i % 97}x{i}" for i in range(60)]
    near, far = [*words[:-5], *"a b c d e".split()], [*words[:-9], *"a b c d e f g h i".split()]
    texts = [" ".join(x) for x in (words, near, far)]
    assert jaccard(shingles(texts[0]), shingles(texts[1])) >= 0.8 > jaccard(shingles(texts[0]), shingles(texts[2]))
    fps = [simhash.fingerprint(t) for t in texts]
    assert min((fps[0] ^ fps[1]).bit_count(), (fps[0] ^ fps[2]).bit_count()) > simhash.MAX_DIFFERENT
    docs = spark.createDataFrame([(7, texts[1]), (3, texts[0]), (None, texts[0])], "doc_id long, text string")
    assert [r.doc_id for r in simhash.keep_first(docs).collect()] == [3]
    docs = spark.createDataFrame([(3, texts[0]), (7, texts[2])], "doc_id long, text string")
    assert sorted(r.doc_id for r in simhash.keep_first(docs).collect()) == [3, 7]


def least_of_groups(rows):
    """(the smallest id of each group, how many pairs only their shingles connect), from all pairs."""
    sets, fps = [shingles(r.text) for r in rows], np.array([simhash.fingerprint(r.text) for r in rows], np.uint64)
    up = list(range(len(rows)))

    def find(v):
        while up[v] != v:
            v = up[v]
        return v

    far = 0
    for i in range(len(rows)):
        near = np.bitwise_count(fps ^ fps[i]) <= simhash.MAX_DIFFERENT
        for j in range(i):
            a, b = len(sets[i]), len(sets[j])
            similar = min(a, b) >= 0.8 * max(a, b) and jaccard(sets[i], sets[j]) >= 0.8
            far += similar and not near[j]
            if near[j] or similar:
                up[find(i)] = find(j)
    least = {}
    for i, r in enumerate(rows):
        least[find(i)] = min(r.doc_id, least.get(find(i), r.doc_id))
    return list(least.values()), far


def test_one_of_each_exact_group_stays(spark, monkeypatch):
    """Every pair of sf0.01 by brute force; small slices make buckets span several cells."""
    monkeypatch.setattr(simhash, "CELL_SHINGLES", 300)
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    want, far = least_of_groups(docs.select("doc_id", "text").collect())
    assert far > 0
    assert sorted(r.doc_id for r in simhash.keep_first(docs).collect()) == sorted(want)


def test_rows_of_one_id_are_told_apart_by_text(spark):
    a, b, c = (" ".join(f"{x}{i}" for i in range(40)) for x in "abc")
    rows = [(1, a, "x"), (1, b, "x"), (1, b, "y"), (1, b, "x"), (2, b, "x"), (None, c, "x"), (None, c, "x"), (None, a, "x"), (3, None, "x"), (4, "", "x")]
    docs = spark.createDataFrame(rows, "doc_id long, text string, key string")
    got = sorted(((str(r.doc_id), r.text, r.key) for r in simhash.keep_first(docs).collect()), key=str)
    assert got == sorted([("1", a, "x"), ("1", b, "x"), ("None", c, "x"), ("3", None, "x")], key=str)
    assert simhash.keep_first(docs.limit(0)).collect() == []
    assert simhash.near_duplicates(docs.limit(0)).collect() == []


def test_filter_of_listed_rows_loses_and_adds_none(spark, listed, monkeypatch):
    """Null ids, repeated rows, several blocks, and bits so few that most other rows pass the filter too."""
    ids = [None, *range(800)]
    rows = spark.createDataFrame([(i, f"k{j}", "text") for i in ids for j in range(2)] * 2, "doc_id long, key string, text string")
    every = listed(rows)
    for bits in (12, 1):
        monkeypatch.setattr(simhash, "FILTER_SHARE", bits)
        monkeypatch.setattr(simhash, "FILTER_BITS", 4096)
        for n in (0, 700):
            some = spark.createDataFrame([(i, "k1") for i in ids[:n]], "doc_id long, key string")
            inside = set(ids[:n])
            want = [r for r in every if r[1] == "k1" and r[0] in inside]
            assert listed(simhash._rows_of(rows, some, "left_semi")) == want
            assert listed(simhash._rows_of(rows, some, "left_anti")) == [r for r in every if r[1] != "k1" or r[0] not in inside]
            met, may = simhash._filtered(rows, some)
            assert len(want) <= met.where(may).count() <= (1.1 * len(want) + 100 if bits == 12 else len(ids) * 4)


def shuffled(spark):
    store = spark.sparkContext._jsc.sc().statusStore()
    found, total = store.stageList(None, False, False, spark.sparkContext._gateway.new_array(spark.sparkContext._jvm.double, 0), None).iterator(), 0
    while found.hasNext():
        total += found.next().shuffleWriteBytes()
    return total


def test_texts_stay_where_they_are(spark, tmp_path):
    """Lists too large to broadcast don't move the texts that they don't name."""
    pick = np.random.default_rng(5)
    texts = [" ".join(pick.bytes(4).hex() for _ in range(1500)) for _ in range(300)]
    texts += [t + " more" for t in texts[:5]]
    spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string").write.parquet(f"{tmp_path}/docs")
    docs, size = spark.read.parquet(f"{tmp_path}/docs"), spark.conf.get("spark.sql.autoBroadcastJoinThreshold")
    spark.conf.set("spark.sql.autoBroadcastJoinThreshold", "-1")
    try:
        before = shuffled(spark)
        assert sorted(r.doc_id for r in simhash.keep_first(docs).select("doc_id", "text").collect()) == list(range(300))
        assert shuffled(spark) - before < 0.5 * sum(map(len, texts))
    finally:
        spark.conf.set("spark.sql.autoBroadcastJoinThreshold", size)
