"""Quality classifier: a byte-level convolutional network in numpy.

A text's UTF-8 bytes are cut into overlapping chunks that cover the whole document. Learned
filters six bytes wide slide over each chunk at every second byte. Their responses are max-pooled
over pieces of the chunk, and of these maxima the largest and the smallest are kept: what occurs
anywhere, and what occurs all along, as it does in text that repeats itself. A small hidden layer
turns a chunk's pooled values into a logit, and the logits, weighted by the chunks' lengths,
combine into one probability.

A filter's response is a sum of table entries, one for each pair of bytes, so inference is three
gathers a position. Training uses a bounded sample of labelled rows: MAX_TRAIN documents in hash
order, of each as many as TRAIN_CHUNKS chunks (32 KB), of longer ones spread over the document;
it runs on the driver with a fixed seed.

Defined results: a null or empty text gets the labelled share of 1; without any labelled row
every score is 0.5; rows are scored one by one, so null ids and repeated rows pass through; of an
id that repeats among the labelled documents each row counts, within the limit; an empty table
gives an empty result; other columns are ignored by report() and kept by keep_good().
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from graphkeep.llm.common import table

CHUNK = 512
OVERLAP = 8
WIDTH = 6
STRIDE = 2
FILTERS = 16
HIDDEN = 8
#: Places of the filters that a piece of a chunk has.
PIECE = 32
MAX_TRAIN = 3000
TRAIN_CHUNKS = 64
MIN_STEPS = 400
THRESHOLD = 0.3


def chunks(text: str | None) -> tuple[np.ndarray, np.ndarray]:
    """(n, CHUNK) overlapping chunks over all bytes, padded at the end, and the lengths they stand for."""
    raw = np.frombuffer((text or "").encode("utf-8", "surrogatepass"), np.uint8)
    if not len(raw):
        return np.zeros((0, CHUNK), np.uint8), np.zeros(0)
    step = CHUNK - OVERLAP
    n = max(1, -(-(len(raw) - OVERLAP) // step))
    padded = (np.arange(n * step + OVERLAP) & 31).astype(np.uint8)
    padded[: len(raw)] = raw
    lengths = np.full(n, float(step))
    lengths[-1] = len(raw) - (n - 1) * step
    return np.lib.stride_tricks.as_strided(padded, (n, CHUNK), (step, 1)).copy(), lengths


class ByteNet:
    """Parameters and the forward and backward passes over chunks."""

    def __init__(self, seed: int = 11):
        g = np.random.default_rng(seed)
        self.p = {
            "filters": g.normal(0, 0.3, (WIDTH, 256, FILTERS)),
            "hidden": g.normal(0, 0.3, (2 * FILTERS, HIDDEN)),
            "hidden_bias": np.zeros(HIDDEN),
            "out": g.normal(0, 0.4, HIDDEN),
            "out_bias": np.zeros(1),
        }
        self.prior = 0.5
        self.tables: np.ndarray | None = None

    def compile(self) -> None:
        """Tables by byte pairs: filters at bytes 0-1, 2-3 and 4-5 of a window."""
        a = self.p["filters"].astype(np.float32)
        self.tables = np.stack([(a[k][:, None, :] + a[k + 1][None, :, :]).reshape(65536, FILTERS) for k in range(0, WIDTH, 2)])

    def responses(self, x: np.ndarray) -> np.ndarray:
        pairs = x.view(">u2").astype(np.intp)
        n = pairs.shape[1] - WIDTH // 2 + 1
        r = np.take(self.tables[0], pairs[:, :n], axis=0)
        for k in range(1, WIDTH // 2):
            r += np.take(self.tables[k], pairs[:, k : k + n], axis=0)
        return r

    def pooled(self, x: np.ndarray) -> np.ndarray:
        """Of each filter's maxima over the pieces, the largest and the smallest."""
        r = self.responses(x)
        tops = np.maximum.reduceat(r, np.arange(0, r.shape[1], PIECE), axis=1)
        return np.concatenate([tops.max(axis=1), tops.min(axis=1)], axis=1)

    def places(self, r: np.ndarray) -> np.ndarray:
        """Where the values that pooled() keeps stand: (chunks, 2 * FILTERS)."""
        at = np.stack([r[:, a : a + PIECE].argmax(axis=1) + a for a in range(0, r.shape[1], PIECE)], axis=1)
        tops = np.take_along_axis(r, at, axis=1)
        pick = lambda best: np.take_along_axis(at, best[:, None, :], axis=1)[:, 0, :]
        return np.concatenate([pick(tops.argmax(axis=1)), pick(tops.argmin(axis=1))], axis=1)

    def chunk_logits(self, pooled: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h = np.tanh(pooled @ self.p["hidden"] + self.p["hidden_bias"])
        return h @ self.p["out"] + self.p["out_bias"], h

    def gradients(self, x: np.ndarray, n: np.ndarray, owner: np.ndarray, y: np.ndarray) -> tuple[float, dict[str, np.ndarray]]:
        """(mean logistic loss, its gradient) for documents' chunks; owner: the document of each chunk."""
        share = n / np.bincount(owner, n)[owner]
        r = self.responses(x)
        at = self.places(r)
        f = np.tile(np.arange(FILTERS), 2)[None, :]
        rows = np.arange(len(x))[:, None]
        pooled = r[rows, at, f]
        logits, h = self.chunk_logits(pooled)
        z = np.clip(np.bincount(owner, logits * share), -30, 30)
        p = 1 / (1 + np.exp(-z))
        loss = float(np.mean(np.logaddexp(0, z) - y * z))
        d_logit = ((p - y) / len(y))[owner] * share
        d_h = d_logit[:, None] * self.p["out"][None, :] * (1 - h**2)
        d_pooled = d_h @ self.p["hidden"].T
        d_filters = np.zeros_like(self.p["filters"])
        for k in range(WIDTH):
            np.add.at(d_filters[k], (x[rows, at * STRIDE + k], np.broadcast_to(f, at.shape)), d_pooled)
        return loss, {
            "filters": d_filters,
            "hidden": pooled.T @ d_h,
            "hidden_bias": d_h.sum(axis=0),
            "out": h.T @ d_logit,
            "out_bias": d_logit.sum(keepdims=True),
        }

    def scores(self, texts: list[str | None], group: int = 256) -> np.ndarray:
        """Probabilities of label 1, a few hundred chunks at a time whatever the texts' lengths."""
        total, weight = np.zeros(len(texts)), np.zeros(len(texts))
        held: list[tuple[int, np.ndarray, np.ndarray]] = []
        count = 0

        def flush() -> None:
            x, n = np.concatenate([h[1] for h in held]), np.concatenate([h[2] for h in held])
            owner = np.repeat([h[0] for h in held], [len(h[2]) for h in held])
            for at in range(0, len(x), group):
                s = slice(at, at + group)
                logits, _ = self.chunk_logits(self.pooled(x[s]))
                np.add.at(total, owner[s], logits * n[s])
                np.add.at(weight, owner[s], n[s])

        for i, t in enumerate(texts):
            x, n = chunks(t)
            if len(n):
                held.append((i, x, n))
                count += len(n)
            if count >= group:
                flush()
                held, count = [], 0
        if held:
            flush()
        with np.errstate(invalid="ignore", divide="ignore"):
            p = 1 / (1 + np.exp(-np.clip(total / weight, -30, 30)))
        return np.where(weight > 0, p, self.prior)


def train(examples: list[tuple[np.ndarray, np.ndarray, int]], epochs: int = 8, batch: int = 48, seed: int = 11) -> ByteNet:
    """Fits a network to (chunks, lengths, label) by Adam on the logistic loss."""
    net = ByteNet(seed)
    examples = [e for e in examples if len(e[1])]
    if examples:
        net.prior = float(np.mean([e[2] for e in examples]))
    else:
        net.p["out"][:] = 0
    g = np.random.default_rng(seed)
    moments = {k: (np.zeros_like(v), np.zeros_like(v)) for k, v in net.p.items()}
    epochs = max(epochs, -(-MIN_STEPS * batch // max(len(examples), 1)))
    step, steps = 0, epochs * -(-len(examples) // batch)
    for _ in range(epochs):
        order = g.permutation(len(examples))
        for at in range(0, len(order), batch):
            ids = order[at : at + batch]
            x = np.concatenate([examples[i][0] for i in ids])
            n = np.concatenate([examples[i][1] for i in ids])
            owner = np.repeat(np.arange(len(ids)), [len(examples[i][1]) for i in ids])
            y = np.array([examples[i][2] for i in ids], float)
            net.compile()
            _, grads = net.gradients(x, n, owner, y)
            step += 1
            rate = 0.02 * (1 - 0.9 * step / steps)
            for name, grad in grads.items():
                m, v = moments[name]
                m += 0.1 * (grad - m)
                v += 0.01 * (grad**2 - v)
                net.p[name] -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    net.compile()
    return net


def held_out(doc_id: str | Column, modulus: int, remainder: int) -> Column:
    """True where crc32 of the id as text leaves the remainder; false for a null id."""
    column = F.col(doc_id) if isinstance(doc_id, str) else doc_id
    return F.coalesce(F.crc32(column.cast("string")) % modulus == remainder, F.lit(False))


def training_rows(docs: DataFrame, labels: DataFrame, label: str, held: Column, limit: int) -> DataFrame:
    """(doc_id, text, label) of at most limit labelled documents outside the held-out part, in hash order.

    Their ids, at most limit many, are what is broadcast. An id labelled twice counts with its
    larger label; of documents that repeat an id each is a row, and the limit holds for rows again
    before anything reaches the driver.
    """
    usable = labels.where(F.col("doc_id").isNotNull() & F.col(label).isNotNull() & ~held)
    one = usable.groupBy("doc_id").agg(F.max(label).cast("int").alias("label"))
    order = F.md5(F.col("doc_id").cast("string"))
    picked = one.orderBy(order, "doc_id").limit(limit)
    found = docs.select("doc_id", "text").join(F.broadcast(picked), "doc_id").select("doc_id", "text", "label")
    return found.orderBy(order, "doc_id", F.xxhash64("text")).limit(limit)


def fit(docs: DataFrame, labels: DataFrame, label: str, held: Column, limit: int = MAX_TRAIN) -> ByteNet:
    """Learns from a bounded sample; executors cut the texts, so at most limit * TRAIN_CHUNKS chunks travel."""

    def cut(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            rows = []
            for i, t, y in zip(batch["doc_id"], batch["text"], batch["label"]):
                x, n = chunks(t)
                at = np.unique(np.linspace(0, len(n) - 1, TRAIN_CHUNKS).astype(int)) if len(n) else []
                rows.append((i, y, x[at].tobytes(), n[at].tobytes()))
            yield pd.DataFrame(rows, columns=["doc_id", "label", "x", "n"])

    sample = training_rows(docs, labels, label, held, limit)
    rows = sample.mapInPandas(cut, "doc_id long, label int, x binary, n binary").collect()
    rows.sort(key=lambda r: (r.doc_id, bytes(r.x)))
    return train(
        [(np.frombuffer(r.x, np.uint8).reshape(-1, CHUNK), np.frombuffer(r.n), r.label) for r in rows]
    )


def scorer(net: ByteNet):
    """A column function: text to probability."""
    parameters, prior = {k: v.astype(np.float32) for k, v in net.p.items()}, net.prior

    def score(batches: Iterator[pd.Series]) -> Iterator[pd.Series]:
        own = ByteNet()
        own.p, own.prior = parameters, prior
        own.compile()
        for batch in batches:
            yield pd.Series(own.scores(list(batch)))

    return F.pandas_udf(score, "double")


def report(docs: DataFrame, labels: DataFrame) -> DataFrame:
    """doc_id, held_out, score and predicted for every document."""
    net = fit(docs, labels, "quality", held_out("doc_id", 5, 0))
    scored = docs.select("doc_id", held_out("doc_id", 5, 0).alias("held_out"), scorer(net)("text").alias("score"))
    return scored.withColumn("predicted", (F.col("score") >= THRESHOLD).cast("int"))


def query(spark: SparkSession, sf_dir: str) -> DataFrame:
    return report(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"))


def keep_good(docs: DataFrame, training_docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """docs that the classifier, learned from training_docs, doesn't reject."""
    net = fit(training_docs, labels, "quality", held_out("doc_id", 5, 0))
    return docs.where(scorer(net)("text") >= threshold)
