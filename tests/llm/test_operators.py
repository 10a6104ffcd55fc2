"""Corpus operators against brute force, and their defined results on awkward input."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from graphkeep.llm import (
    decontamination, html_main, mixing, mtree, pii, quality, queries, secret_scan, simhash, toxicity, url_lists,
)
from graphkeep.llm.html_labels import PAGES
from tests.oracle import assert_same

DOCS = "doc_id long, text string, lang string, source string, n_chars long, spans string, score double"


def docs_of(spark, rows):
    """Documents with extra columns whose names clash with outputs."""
    return spark.createDataFrame([(i, t, "en", s, len(t or ""), "x", 0.0) for i, t, s in rows], DOCS)


@pytest.fixture(scope="module")
def awkward(spark):
    rows = [(1, "a b c", "s"), (1, "a b c", "s"), (2, None, "s"), (3, "", None), (None, "d e f g h", "t"), (4, " \t\n", "t")]
    return docs_of(spark, [*rows, (5, "word " * 20000, "u"), (6, "x" * 100000, "u")])


@pytest.fixture(scope="module")
def labels(spark):
    return spark.createDataFrame([(1, 1, 0), (1, 1, 0), (3, 0, 1), (None, 1, 1), (5, None, 0), (6, 0, 1)], "doc_id long, quality int, toxic int")


def digest(parts):
    return hashlib.sha256(",".join(f"{k}:{a}:{b}" for k, a, b in parts).encode()).hexdigest()


# --- personal data


def luhn(d):
    twice = [int(c) * (1 + i % 2) for i, c in enumerate(reversed(d))]
    return sum(x - 9 if x > 9 else x for x in twice) % 10 == 0


def pii_brute(t):
    out = [("email", *m.span()) for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)]
    ip = re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t)
    out += [("ip", *m.span()) for m in ip if all(int(x) <= 255 for x in m[0].split("."))]
    for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t):
        d = re.sub("[^0-9]", "", m[0])
        if 16 <= len(d) <= 19 and luhn(d):
            out.append(("card", *m.span()))
    phone = re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t)
    return out + [("phone", *m.span()) for m in phone if 8 <= len(re.sub("[^0-9]", "", m[0])) <= 15]


def test_pii_equals_brute_force(spark):
    rnd = random.Random(3)
    texts = ["".join(rnd.choice("ab1.2@-+ 9(%5é\U0001f600_Z") for _ in range(rnd.randint(0, 60))) for _ in range(800)]
    texts += ["".join(rnd.choice("0123456789 -.") for _ in range(rnd.randint(0, 90))) for _ in range(800)]
    texts += [None, "", "1 " * 30000, "a." * 30000 + "@b", "a@b" + ".c" * 30000, "1." * 30000, "4111 1111 1111 1111, 4111-1111-1111-1111"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in pii.report(df).collect():
        assert r.base_sha256 == digest(pii_brute(texts[r.doc_id] or "")), texts[r.doc_id]


def test_pii_scores(spark):
    df = spark.createDataFrame([(1, "my bank account GB82 WEST 1234 5698 7654 32, thanks"), (2, "GB82 WEST 1234 5698 7654 31")], "doc_id long, text string")
    first, second = pii.report(df).orderBy("doc_id").collect()
    assert (first.n_iban, second.n_iban) == (1, 0) and first.max_score == 1.0 and second.max_score == 0.0
    assert first.spans == "iban:16:43"


def test_account_numbers_end_where_their_country_says(spark):
    whole = "DE89370400440532013000"
    texts = [f"{whole} BIC COBADEFF", f"{whole} 100", f"{whole} AND", f"{whole} (x)", "DE89 3704 0044 0532 0130 00 00 BIC", f"{whole}0", "XX89370400440532013000", "NO9386011117947,BE68539007547034"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = [r.spans for r in pii.report(df).orderBy("doc_id").collect()]
    assert got == ["iban:0:22"] * 4 + ["iban:0:27", "", "", "iban:0:15,iban:16:32"]


def test_pii_context_ends_at_other_matches(spark):
    far = "x" * 60
    texts = [f"mail a@b.cd {far} e@f.gh", f"a@mail.cd {far} e@f.gh"]
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    got = pii.find(df).orderBy("doc_id").collect()
    assert [[round(s.score, 2) for s in r.email] for r in got] == [[0.95, 0.8], [0.8, 0.8]]


def test_pii_time_grows_with_the_matches(spark):
    import time

    def seconds(n):
        text = " ".join(f"user{i}@host.example 10.0.0.{i % 300}" for i in range(n))
        start = time.time()
        row = pii.report(spark.createDataFrame([(1, text)], "doc_id long, text string")).first()
        assert row.n_email == n
        ends = [int(x.split(":")[2]) for x in row.spans.split(",") if x.startswith("email")]
        assert ends == [m.end() for m in re.finditer(r"\S+@\S+", text)]
        return time.time() - start

    few, many = min(seconds(400) for _ in range(2)), seconds(50000)
    assert many < few + 30


def test_pii_on_awkward_rows(spark, awkward):
    rows = pii.report(awkward).collect()
    assert len(rows) == awkward.count() and {r.spans for r in rows} == {""}
    assert pii.report(awkward.limit(0)).collect() == []
    clash = spark.createDataFrame([(None, "a@b.cd", "mine"), (None, "a@b.cd", "mine")], "doc_id long, text string, email string")
    assert [[s.value for s in r.email] for r in pii.find(clash).collect()] == [["a@b.cd"]] * 2
    assert pii.find(clash, prefix="p_").columns == ["doc_id", "text", "email", "p_email", "p_ip", "p_card", "p_phone", "p_iban"]


# --- secrets


def secret_brute(t):
    assign = r"""(?:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
    out = [(m.start(), 0, m.end()) for m in re.finditer(assign, t, re.I | re.A) if len(m[1]) >= 6]
    out += [(m.start(), 1, m.end()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20]
    out += [(m.start(), 2, m.end()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
    return [(("assign", "access", "hex")[k], s, e) for s, k, e in sorted(out)]


def test_secrets(spark, sf_dir):
    rnd = random.Random(1)
    texts = [r.text for r in spark.read.parquet(f"{sf_dir}/documents.parquet").collect()]
    texts += ["Token='abc123' AKIA" + "A1" * 9 + " " + "0f" * 12, "ſecret = abcdefgh", "", None]
    key = "".join(rnd.choice(secret_scan.ALPHABET[:62]) for _ in range(40))
    texts.append(f"see {key} there")
    df = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    for r in secret_scan.report(df).collect():
        base = secret_brute(texts[r.doc_id] or "")
        assert r.base_sha256 == digest(base)
        assert (r.n_assign, r.n_access, r.n_hex) == tuple(sum(x[0] == k for x in base) for k in ("assign", "access", "hex"))
    assert secret_scan.report(df.where(F.col("doc_id") == len(texts) - 1)).first().spans == "random:4:44"
    masked = secret_scan.redact(df).orderBy("doc_id").collect()
    assert masked[-1].text == "see [random] there" and masked[-2].text is None
    assert not any(secret_brute(r.text or "") for r in masked)


def test_markov_ratio_tells_held_out_samples_apart():
    model = secret_scan.MarkovRatio(secret_scan.sample_strings())
    scores = [(model.score(s), y) for s, y in secret_scan.sample_strings(1000, seed=99)]
    assert np.mean([(s > secret_scan.THRESHOLD) == y for s, y in scores]) > 0.999


# --- near copies


def simhash_brute(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", re.sub("[A-Z]", lambda m: m[0].lower(), t or ""))
    shingles = [" ".join(w[i : i + 4]) for i in range(max(1, len(w) - 3))] if w else []
    h = [xxhash.xxh64(s.encode(), seed=42).intdigest() for s in shingles]
    return sum(1 << b for b in range(64) if sum(x >> b & 1 for x in h) * 2 > len(h))


def classes_brute(ids, fps):
    up = {i: i for i in ids}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in range(len(ids)):
        for b in range(a):
            if (fps[a] ^ fps[b]).bit_count() <= 4:
                x, y = find(ids[a]), find(ids[b])
                up[max(x, y)] = min(x, y)
    return {i: find(i) for i in ids}


def test_simhash_equals_brute_force(spark, sf_dir):
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    rows = docs.collect()
    fps = [simhash_brute(r.text) for r in rows]
    want = classes_brute([r.doc_id for r in rows], fps)
    got = {r.doc_id: r for r in simhash.near_duplicates(docs).collect()}
    assert all(got[r.doc_id].fingerprint == f"{f:016x}" and got[r.doc_id].component_id == want[r.doc_id] for r, f in zip(rows, fps))


@pytest.mark.parametrize("blocks", [2, 3, 4])
def test_links_of_dense_and_sparse_fingerprints(spark, blocks):
    rnd = random.Random(blocks)
    base = rnd.getrandbits(64)
    fps = {base ^ sum(1 << b for b in rnd.sample(range(64), rnd.randint(0, 3))) for _ in range(400)}
    fps |= {rnd.getrandbits(64) for _ in range(300)}
    for x in list(fps)[:200]:
        fps.add(x ^ sum(1 << b for b in rnd.sample(range(64), 4)))
    fps = sorted(fps)
    signed = [(x - (1 << 64) if x >> 63 else x,) for x in fps]
    edges = simhash.links(spark.createDataFrame(signed, "fp long"), blocks=blocks).collect()
    up = {x[0]: x[0] for x in signed}

    def find(x):
        while up[x] != x:
            x = up[x]
        return x

    for e in edges:
        x, y = find(e.a), find(e.b)
        up[max(x, y)] = min(x, y)
    want = classes_brute([x[0] for x in signed], fps)
    assert {v: find(v) for v in up} == want
    assert len(edges) < 20 * len(fps)


def test_keep_first(spark, awkward):
    kept = simhash.keep_first(awkward)
    assert kept.columns == awkward.columns
    # Null, empty and blank texts have one fingerprint; the row without an id stays.
    assert sorted((r.doc_id is None, r.doc_id or 0) for r in kept.collect()) == [(False, 1), (False, 2), (False, 5), (False, 6), (True, 0)]


# --- classifiers


def share_right(scored, truth):
    return np.mean([(r.score >= 0.3) == truth[r.doc_id] for r in scored if r.held_out and r.doc_id in truth])


def test_quality_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = quality.report(docs, labels).collect()
    assert len(got) == docs.count() and all(0 <= r.score <= 1 for r in got)
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 5 == 0) for r in got)
    assert share_right(got, {r.doc_id: bool(r.quality) for r in labels.collect()}) >= 0.95


def test_quality_chunks_cover_everything():
    for n in (1, 7, 8, 504, 512, 513, 1500):
        text = "".join(chr(33 + i % 90) for i in range(n))
        x, lengths = quality.chunks(text)
        step = quality.CHUNK - quality.OVERLAP
        joined = b"".join(x[i, :step].tobytes() for i in range(len(x))) + x[-1, step:].tobytes()
        assert joined[:n] == text.encode() and lengths.sum() == n


def test_network_equals_a_plain_convolution():
    """Window by window, filter by filter, over every byte of the text."""
    net = quality.ByteNet(3)
    net.compile()
    texts = ["", "a", "plain words and some more of them", "ab" * 700, "ünïcödé " * 90, "".join(chr(40 + i * i % 80) for i in range(2100))]
    w = net.p["filters"]
    for text, got in zip(texts, net.scores(texts)):
        raw = list(text.encode())
        if not raw:
            assert got == net.prior
            continue
        step, total = quality.CHUNK - quality.OVERLAP, 0.0
        count = max(1, -(-(len(raw) - quality.OVERLAP) // step))
        whole = raw + [i & 31 for i in range(len(raw), count * step + quality.OVERLAP)]
        for c in range(count):
            chunk = whole[c * step : c * step + quality.CHUNK]
            out = [[sum(w[k, chunk[at + k], f] for k in range(quality.WIDTH)) for f in range(quality.FILTERS)] for at in range(0, quality.CHUNK - quality.WIDTH + 1, quality.STRIDE)]
            tops = [np.max(out[i : i + quality.PIECE], axis=0) for i in range(0, len(out), quality.PIECE)]
            pooled = np.r_[np.max(tops, axis=0), np.min(tops, axis=0)]
            logit = np.tanh(pooled @ net.p["hidden"] + net.p["hidden_bias"]) @ net.p["out"] + net.p["out_bias"][0]
            total += logit * (step if c + 1 < count else len(raw) - c * step)
        assert got == pytest.approx(1 / (1 + np.exp(-total / len(raw))), abs=1e-4)


def test_gradients_equal_differences():
    net = quality.ByteNet(5)
    parts = [quality.chunks(t) for t in ("some text to learn from, long enough for a piece or two. " * 12, "xyxyxyxy" * 20)]
    x, n = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    owner, y = np.repeat([0, 1], [len(p[1]) for p in parts]), np.array([1.0, 0.0])

    def loss():
        net.tables = np.stack([(net.p["filters"][k][:, None, :] + net.p["filters"][k + 1][None, :, :]).reshape(65536, -1) for k in range(0, quality.WIDTH, 2)])
        return net.gradients(x, n, owner, y)

    grads = loss()[1]
    rnd = np.random.default_rng(1)
    for name, grad in grads.items():
        for at in rnd.permutation(np.argwhere(np.abs(grad) > 1e-4))[:6]:
            at = tuple(at)
            old = net.p[name][at]
            net.p[name][at] = old + 1e-5
            above = loss()[0]
            net.p[name][at] = old - 1e-5
            below = loss()[0]
            net.p[name][at] = old
            assert (above - below) / 2e-5 == pytest.approx(grad[at], rel=0.02, abs=1e-5)


def test_training_rows_keep_their_limit(spark, awkward, labels):
    rows = awkward.unionByName(awkward).unionByName(awkward)
    got = quality.training_rows(rows, labels, "toxic", quality.held_out("doc_id", 4, 2), 2).collect()
    assert len(got) == 2


def test_toxicity_on_held_out_rows(spark):
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    got = toxicity.report(docs, labels).collect()
    assert all(r.held_out == (zlib.crc32(str(r.doc_id).encode()) % 4 == 2) for r in got)
    assert share_right(got, {r.doc_id: bool(r.toxic) for r in labels.collect()}) >= 0.9


def sparse(v):
    terms = np.array(sorted(v), np.int64)
    w = np.array([v[t] for t in terms.tolist()], float)
    return terms, w / np.sqrt(w @ w)


@pytest.mark.parametrize("block", [4, 32, 1000])
def test_block_max_search_is_exact(block):
    rnd = random.Random(5)
    vectors = [sparse({min(int(rnd.expovariate(0.1)), 60): rnd.random() for _ in range(rnd.randint(1, 9))}) for _ in range(700)]
    vectors[300:340] = [vectors[0]] * 40
    index = toxicity.BlockMaxIndex(vectors, list(range(1000, 1700)), 61, block)
    assert 0 < (index.common >= 0).sum() < 61
    full = np.zeros((700, 61))
    for i, (t, w) in enumerate(vectors):
        full[i, t] = w
    for (at, cos), q in zip(index.nearest(vectors[:90], 9), full):
        every = sorted((-round(float(c), 12), 1000 + i) for i, c in enumerate(full @ q) if c > 0)[:9]
        assert [(round(-c, 9), i) for c, i in zip(cos.tolist(), index.ids[at].tolist())] == [(round(c, 9), i) for c, i in every]
    if block == 32:
        assert index.scored < 0.8 * 90 * index.blocks  # bounds spare blocks


def test_nearest_examples_equal_brute_force_on_documents(spark):
    """Cosines over all words of all examples: nobody that shares a word stays without neighbours."""
    sf = "/root/testdata/sf0.01"
    docs, labels = spark.read.parquet(f"{sf}/documents.parquet"), spark.read.parquet(f"{sf}/labels.parquet")
    model = toxicity.fit(docs, labels, "toxic", quality.held_out("doc_id", 4, 2))
    toxic = {r.doc_id: r.toxic for r in labels.collect() if zlib.crc32(str(r.doc_id).encode()) % 4 != 2}
    texts = {r.doc_id: r.text for r in docs.collect()}
    examples = {i: toxicity.counts(texts[i]) for i in toxic if i in texts}
    words = sorted({w for c in examples.values() for w in c})
    assert len(words) == len(model.terms) > 10000
    n, ones = len(examples), sum(toxic[i] for i in examples)
    worth = {}
    for w in words:
        a = sum(toxic[i] for i, c in examples.items() if w in c)
        b = sum(1 - toxic[i] for i, c in examples.items() if w in c) if a else sum(w in c for c in examples.values())
        r = (a * (n - ones) - b * ones) / max((a + b) * (n - a - b) * ones * (n - ones), 1) ** 0.5
        r *= (a + b) / (a + b + 2)
        worth[w] = (np.log((1 + n) / (1 + a + b)) + 1) * (0.02 + max(r - 2 / n**0.5, 0))
    vector = lambda c: {w: (1 + np.log(m)) * worth[w] for w, m in c.items() if w in worth}
    unit = lambda v: {w: x / sum(y * y for y in v.values()) ** 0.5 for w, x in v.items()}
    own = {i: unit(vector(c)) for i, c in examples.items()}
    some = sorted(texts)[::17]
    got = model.scores([texts[i] for i in some])
    assert len(got) == len(some)
    for i, (_, evidence) in zip(some, got):
        q = unit(vector(toxicity.counts(texts[i])))
        cos = {e: sum(x * v[w] for w, x in q.items() if w in v) for e, v in own.items()}
        want = sorted((-round(c, 9), e) for e, c in cos.items() if c > 0)[: toxicity.NEIGHBOURS]
        assert [-c for c, _ in want] == pytest.approx([cos[e] for e in evidence], abs=1e-9)
        assert len(evidence) == len(want) and (evidence or not q)


@pytest.mark.parametrize("operator", [quality, toxicity])
def test_classifiers_on_awkward_rows(spark, awkward, labels, operator):
    got = operator.report(awkward, labels).collect()
    assert len(got) == awkward.count() and all(0 <= r.score <= 1 for r in got)
    assert len({r.score for r in got if r.doc_id == 1}) == 1
    none = operator.report(awkward, labels.limit(0)).collect()
    assert {r.score for r in none} == {0.5}
    assert operator.report(awkward.limit(0), labels).collect() == []


# --- benchmark items


def edits(item, text):
    row, best = list(range(len(item) + 1)), len(item)
    for c in text:
        previous, row[0] = row[0], 0
        for i, x in enumerate(item, 1):
            previous, row[i] = row[i], min(row[i] + 1, row[i - 1] + 1, previous + (x != c))
        best = min(best, row[-1])
    return best


def test_bit_parallel_distance():
    rnd = random.Random(2)
    for _ in range(500):
        a = "".join(rnd.choice("abc") for _ in range(rnd.randint(1, 9)))
        b = "".join(rnd.choice("abc") for _ in range(rnd.randint(0, 14)))
        assert decontamination.best_match(a, b)[0] == edits(a, b)


def test_decontamination_equals_brute_force(spark, sf_dir):
    rnd = random.Random(4)
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text").limit(60).collect()
    items = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf_dir}/benchmark.parquet").collect()]
    rows = [(r.doc_id, r.text[:1500]) for r in docs]
    for n, (_, t) in enumerate(items[:12]):
        z = list(t)
        for _ in range(n):
            z[rnd.randrange(len(z))] = rnd.choice("xyz")
        rows.append((10000 + n, "Before. " + "".join(z) + " After."))
    index = decontamination.ItemIndex(items[:12])
    want = set()
    for d, t in rows:
        for (i, x), k in zip(index.items, index.budget):
            if edits(x, decontamination.normalized(t)) <= k:
                want.add((d, i))
    df = spark.createDataFrame(rows, "doc_id long, text string")
    benchmark = spark.createDataFrame(items[:12], "item_id long, text string")
    got = decontamination.find(df, benchmark).collect()
    assert {(r.doc_id, r.item_id) for r in got} == want
    assert {(r.doc_id, r.item_id) for r in decontamination.find(df, benchmark, block_chars=500).collect()} == want
    texts, found = dict(rows), dict(items)
    for r in got:
        if r.edits == 0:
            assert decontamination.normalized(texts[r.doc_id][r.start : r.end]) == decontamination.normalized(found[r.item_id])
    clean = {r.doc_id for r in decontamination.keep_clean(df, benchmark).collect()}
    assert clean == {d for d, _ in rows} - {d for d, _ in want}


def test_decontamination_on_awkward_rows(spark, awkward):
    items = spark.createDataFrame([(1, None), (2, ""), (3, "..."), (4, "d e f g h")], "item_id long, text string")
    got = decontamination.find(awkward, items).collect()
    assert [(r.doc_id, r.item_id, r.start, r.end) for r in got] == [(None, 4, 0, 9)]
    assert decontamination.find(awkward, items.limit(0)).collect() == []


# --- top k


def test_m_tree_is_exact():
    g = np.random.default_rng(1)
    centres = g.normal(0, 400, (8, 12))
    x = np.round(centres[g.integers(0, 8, 900)] + g.normal(0, 20, (900, 12)))
    x[100:300] = x[0]
    tree = mtree.MTree(x, np.arange(900), page=32)
    for q in range(0, 900, 45):
        s = (x @ x[q]).astype(int)
        want = sorted((-v, i) for i, v in enumerate(s.tolist()) if i != q)[:5]
        assert [(-a, b) for a, b in tree.nearest(x[q], 5, tree.own(x[q], q))] == want
    assert tree.computed < 20 * 900  # the triangle inequality spares most of the distances


def test_top_k(spark, sf_dir):
    assert_same(mtree.query(spark, sf_dir), mtree.SQL, sf_dir)
    v = spark.read.parquet(f"{sf_dir}/embeddings.parquet")
    small = mtree.search(v, v.where("vec_id % 50 = 0"), block_rows=60, query_rows=3)
    assert small.exceptAll(mtree.query(spark, sf_dir)).count() == 0


def test_top_k_on_awkward_rows(spark):
    rows = [(0, [1.0, 2.0]), (1, [1.0, 2.0]), (2, None), (3, [float("nan"), 1.0]), (4, [1.0, None]), (5, [float("inf"), 0.0]), (6, []), (None, [1.0, 1.0]), (7, [1.0])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<float>")
    got = [(r.query_id, r.rank, r.vec_id, r.score) for r in mtree.search(v, v.where("vec_id = 0")).orderBy("rank").collect()]
    assert got == [(0, 1, 1, 256 * 256 * 5), (0, 2, 7, 256 * 256), (0, 3, 6, 0)]
    assert mtree.search(v.limit(0), v).collect() == []


def test_rows_that_repeat_a_vec_id_are_queries_and_candidates(spark):
    rows = [(50, [3.0, 0.0]), (50, [3.0, 0.0]), (50, [1.0, 0.0]), (7, [2.0, 0.0]), (9, [0.0, 1.0])]
    v = spark.createDataFrame(rows, "vec_id long, embedding array<double>")
    got = sorted(tuple(r) for r in mtree.search(v, v.where("vec_id % 50 = 0"), block_rows=2, query_rows=1).collect())
    want, ints = [], [(i, [256 * int(x) for x in e]) for i, e in rows]
    for q in range(3):
        scores = sorted((-sum(a * b for a, b in zip(ints[q][1], e)), i) for n, (i, e) in enumerate(ints) if n != q)
        want += [(50, rank, i, -s) for rank, (s, i) in enumerate(scores, 1)]
    assert got == sorted(want)


# --- pages


def test_labelled_pages_are_found():
    weights = html_main.standard_weights()
    right = total = 0
    for page in PAGES:
        inside = " ".join(re.findall(r"\[\[(.*?)\]\]", page, re.S))
        want = re.sub(r"<[^>]*>", "", re.sub(r"<(?!/?(?:a|b|em)\b)", " <", inside)).split()
        got = html_main.main_text(re.sub(r"\[\[|\]\]", "", page), weights).split()
        right, total = right + sum(min(got.count(w), want.count(w)) for w in set(want)), total + len(want)
    assert right / total >= 0.95


def test_pages(spark, sf_dir):
    pages = spark.read.parquet(f"{sf_dir}/pages.parquet")
    import html

    raw = {r.page_id: r.html for r in pages.collect()}
    for r in html_main.report(pages).collect():
        body = re.search(r"<article>(.*?)(</article>|\Z)", raw[r.page_id], re.S)[1]
        blocks = re.split(r"<(?!/?b>)[^>]*>", body)
        want = " ".join(x for b in blocks if (x := " ".join(html.unescape(re.sub("</?b>", "", b)).split())))
        assert r.text == want and r.n_chars == len(want)


def test_pages_on_awkward_rows(spark):
    rows = [(1, "u", None), (1, "u", ""), (None, None, "<p>"), (2, "u", "<script>var a = '<p>x</p>'"), (3, "u", "<article><p>One &amp; two&nbsp;three &am")]
    got = html_main.report(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()
    assert [r.text for r in got] == ["", "", "", "", "One & two three &am"]


# --- lists


def test_url_lists(spark, sf_dir):
    assert_same(url_lists.query(spark, sf_dir), url_lists.SQL, sf_dir)


def test_url_lists_on_awkward_rows(spark):
    day = "CAST(NULL AS DATE)"
    captures = spark.sql(
        f"""SELECT * FROM VALUES (1, 'http://a.b.com/x/y', DATE '2024-01-05', 'k'), (1, 'http://a.b.com/x/y', DATE '2024-01-05', 'k'),
        (2, NULL, DATE '2024-01-05', 'k'), (3, 'nonsense', DATE '2024-01-05', 'k'), (4, 'http://a.b.com/x', {day}, 'k'),
        (5, 'http://a.b.com/z', DATE '2024-01-20', 'k') AS t(page_id, url, fetched_on, url_verdict)"""
    )
    changes = spark.sql(
        """SELECT * FROM VALUES ('b.com', 'block', 'add', DATE '2024-01-01'), ('b.com', 'block', 'remove', DATE '2024-01-10'),
        ('a.b.com/x', 'allow', 'add', DATE '2024-01-02'), (NULL, 'block', 'add', DATE '2024-01-01') AS t(key, verdict, action, day)"""
    )
    got = sorted((r.page_id, r.url_verdict, r.url_entry) for r in url_lists.judge(captures, changes).collect())
    assert got == [(1, "allow", "a.b.com/x"), (1, "allow", "a.b.com/x"), (2, "unknown", None), (3, "unknown", None), (4, "unknown", None), (5, "keep", None)]
    assert {r.url_verdict for r in url_lists.judge(captures, changes.limit(0)).collect()} == {"keep", "unknown"}


# --- mixing


def test_mixing(spark, sf_dir):
    assert_same(queries.op10_mixing(spark, sf_dir), mixing.SQL, sf_dir)


def test_mix_follows_the_report(spark):
    docs = spark.read.parquet("/root/testdata/sf0.01/documents.parquet")
    taken = {r.doc_id: r for r in mixing.report(docs).collect()}
    copies = mixing.mix(docs)
    assert copies.columns == [*docs.columns, "mix_shard", "mix_copy", "mix_order"]
    per = {r.doc_id: r["count"] for r in copies.groupBy("doc_id").count().collect()}
    assert all(r.taken == r.size * per.get(r.doc_id, 0) and r.taken <= 3 * r.size for r in taken.values())
    source = {r.doc_id: r.source for r in docs.collect()}
    totals = {}
    for r in taken.values():
        t = totals.setdefault(source[r.doc_id], [0, r.target, 0])
        t[0], t[2] = t[0] + r.taken, max(t[2], r.size)
    assert all(abs(a - b) <= c / 2 + 1e-6 for a, b, c in totals.values())
    sizes = [r["count"] for r in copies.groupBy("mix_shard").count().collect()]
    assert len(sizes) == 8 and min(sizes) > 0


def test_more_blocks_take_the_same(spark, monkeypatch):
    docs = spark.read.parquet("/root/testdata/sf0.001/documents.parquet")
    few = sorted((r.doc_id, r.taken) for r in mixing.report(docs).collect())
    monkeypatch.setattr(mixing, "BLOCK_DOCUMENTS", 0.01)
    assert mixing.block_digits(mixing.sizes(docs)) > 2
    assert sorted((r.doc_id, r.taken) for r in mixing.report(docs).collect()) == few


def test_mixing_on_awkward_rows(spark, awkward):
    got = mixing.report(awkward).collect()
    assert len(got) == awkward.count()
    assert all(r.taken <= 3 * r.size for r in got) and {r.size for r in got if r.doc_id in (2, 3, 4)} == {0}
    assert mixing.report(awkward.limit(0)).collect() == [] and mixing.mix(awkward.limit(0)).collect() == []
    assert mixing.mix(awkward).columns[: len(awkward.columns)] == awkward.columns
