"""Random strings after dots and beside patterns."""

import random

from graphkeep.llm import secret_scan

RND = random.Random(5)
MODEL = secret_scan.MarkovRatio(secret_scan.sample_strings())


def key(n):
    return "".join(RND.choice(secret_scan.ALPHABET[:62]) for _ in range(n))


def test_every_part_of_a_dotted_token():
    a, b, c = key(36), key(60), key(43)
    assert secret_scan.spans(f"see {a}.{b}.{c}.", MODEL) == [("random", 4, 40), ("random", 41, 101), ("random", 102, 145)]


def test_what_is_joined_to_a_pattern():
    access, rest = "AKIA" + "Q7" * 8, key(40)
    for join in "/+=":
        found = secret_scan.spans(f"{access}{join}{rest}", MODEL)
        assert found == [("access", 0, 20), ("random", 20, 61)]
        assert rest not in secret_scan.masked(f"{access}{join}{rest}", found)
    before = secret_scan.spans(f"{rest}/{'0f' * 12}/{rest}", MODEL)
    assert before == [("random", 0, 41), ("hex", 41, 65), ("random", 65, 106)]
    assert secret_scan.spans("www.example.com/some_ordinary_path_name", MODEL) == []


def test_secrets_on_awkward_rows(spark):
    rows = [(1, None, 1), (None, "", 2), (2, "password = hunter22", 3), (2, "password = hunter22", 3), (3, "x" * 200000, 4), (4, "a=" + "ab/" * 60000, 5)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, n_hex int")
    got = secret_scan.report(docs).collect()
    assert len(got) == 6 and [r.spans for r in got if r.doc_id == 2] == ["assign:0:19"] * 2
    assert {r.n_hex for r in got} == {0}
    masked = secret_scan.redact(docs)
    assert masked.columns == docs.columns and [r.text for r in masked.where("doc_id = 2").collect()] == ["[assign]"] * 2
    assert secret_scan.report(docs.limit(0)).collect() == [] and secret_scan.redact(docs.limit(0)).collect() == []


def test_false_alarms_on_documents(spark):
    """What the method adds on given documents stands where a random string was planted, or is rare."""
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    added = [s for r in secret_scan.report(docs).collect() for s in r.spans.split(",") if s.startswith("random")]
    assert len(added) <= 0.02 * docs.count()
