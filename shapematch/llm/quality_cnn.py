"""Quality classifier: a byte-level convolutional network in numpy.

A filter looks at ``WIDTH`` consecutive bytes and has a weight for every byte
value at every place.  The document is covered by overlapping chunks of
``CHUNK`` bytes, and in each chunk the strongest response of each filter is
kept.  The mean over chunks and the maximum over chunks of these, weighted and
summed, give the logit of the document.  Scoring holds one block of a document
at a time, whatever its length.

Training reads a bounded sample: at most ``SAMPLE_ROWS`` labelled documents
with at most ``SAMPLE_BYTES`` bytes together, those whose hashed id is smallest
among the rows that may be learned from.  Texts are read whole.

Cases: null and empty texts are scored as one empty chunk; rows without label
are scored like all others; repeated rows get the same score; with no label
(or one class only) the score is the share of label 1, 0.5 if unknown; an
empty table gives an empty result.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

WIDTH = 6
FILTERS = 16
CELL = 64
CHUNK_CELLS = 8  # a chunk has 512 bytes
STEP_CELLS = 7  # and overlaps the next one by 64
CHUNK, STEP = CELL * CHUNK_CELLS, CELL * STEP_CELLS
BLOCK = STEP * 64
SAMPLE_ROWS = 3000
SAMPLE_BYTES = 12 << 20
EPOCHS = 6
BATCH = 32
RATE = 0.02


class Network:
    """``table[j, byte, f]``, ``bias[f]``; ``mean_w`` and ``max_w`` weigh the pooled responses."""

    def __init__(self, seed: int = 7):
        rng = np.random.default_rng(seed)
        self.table = rng.normal(0, 0.15, (WIDTH, 256, FILTERS)).astype(np.float32)
        self.bias = np.zeros(FILTERS, np.float32)
        self.mean_w = rng.normal(0, 0.2, FILTERS).astype(np.float32)
        self.max_w = rng.normal(0, 0.1, FILTERS).astype(np.float32)
        self.out = np.zeros(1, np.float32)

    def weights(self):
        return [self.table, self.bias, self.mean_w, self.max_w, self.out]

    def pairs(self):
        """Two places share one lookup: a table over pairs of bytes for each."""
        t = self.table
        return [(t[j][:, None, :] + t[j + 1][None, :, :]).reshape(65536, FILTERS) for j in range(0, WIDTH, 2)]


def padded(data: bytes) -> np.ndarray:
    """The bytes, and zeros up to a whole number of chunks, and for the last window."""
    chunks = max(1, -(-(len(data) - (CHUNK - STEP)) // STEP))
    out = np.zeros((chunks - 1) * STEP + CHUNK + WIDTH, np.uint8)
    out[: len(data)] = np.frombuffer(data, np.uint8)
    return out


def responses(b: np.ndarray, pairs) -> np.ndarray:
    two = b[:-1].astype(np.int32) * 256 + b[1:]
    n = len(b) - WIDTH
    r = pairs[0][two[:n]]
    for j, p in enumerate(pairs[1:], 1):
        r += p[two[2 * j : 2 * j + n]]
    return r


def pooled(data: bytes, net: Network, pairs) -> tuple[np.ndarray, np.ndarray]:
    """Mean and maximum over chunks of the strongest responses, block by block."""
    total, top, n = np.zeros(FILTERS, np.float64), np.full(FILTERS, -np.inf), 0
    at = 0
    while True:
        last = at + BLOCK + (CHUNK - STEP) + WIDTH >= len(data)
        part = data[at:] if last else data[at : at + BLOCK + (CHUNK - STEP) + WIDTH]
        b = padded(part) if last else np.frombuffer(part, np.uint8)
        r = responses(b, pairs)
        cells = r.reshape(-1, CELL, FILTERS).max(axis=1)
        k = (len(cells) - CHUNK_CELLS) // STEP_CELLS + 1
        view = np.lib.stride_tricks.sliding_window_view(cells, CHUNK_CELLS, axis=0)[::STEP_CELLS][:k]
        strongest = np.maximum(view.max(axis=-1) + net.bias, 0)
        total += strongest.sum(axis=0)
        top = np.maximum(top, strongest.max(axis=0))
        n += k
        if last:
            return total / n, top
        at += BLOCK


def score(text: str | bytes | None, net: Network, pairs) -> float:
    data = text if isinstance(text, bytes) else (text or "").encode("utf-8", "replace")
    mean, top = pooled(data, net, pairs)
    z = float(mean @ net.mean_w + top @ net.max_w + net.out[0])
    return float(1 / (1 + np.exp(-np.clip(z, -40, 40))))


def train(texts: list[bytes], labels: np.ndarray, seed: int = 7) -> Network:
    """Adam on the log loss; the gradient of a maximum goes to the window that reached it."""
    net = Network(seed)
    labels = np.asarray(labels, np.float32)
    share = float(labels.mean()) if len(labels) else 0.5
    if share in (0.0, 1.0) or not len(labels):
        for w in net.weights():
            w[...] = 0
        p = min(max(share, 1e-3), 1 - 1e-3)
        net.out[0] = np.log(p / (1 - p))
        return net
    net.out[0] = np.log(share / (1 - share))
    rng = np.random.default_rng(seed)
    state = [(np.zeros_like(w), np.zeros_like(w)) for w in net.weights()]
    weight = {0.0: 0.5 / (1 - share), 1.0: 0.5 / share}
    prepared = [padded(t) for t in texts]
    step = 0
    per_epoch = -(-len(texts) // BATCH)
    for _ in range(max(EPOCHS, -(-120 // per_epoch))):
        order = rng.permutation(len(texts))
        for begin in range(0, len(order), BATCH):
            pairs = net.pairs()
            grads = [np.zeros_like(w) for w in net.weights()]
            batch = order[begin : begin + BATCH]
            for i in batch:
                b = prepared[i]
                r = responses(b, pairs)
                chunks = np.lib.stride_tricks.sliding_window_view(r, CHUNK, axis=0)[::STEP]  # k, filters, bytes
                where = chunks.argmax(axis=-1)
                raw = np.take_along_axis(chunks, where[..., None], -1)[..., 0] + net.bias
                strongest = np.maximum(raw, 0)
                k = len(strongest)
                best = strongest.argmax(axis=0)
                mean, top = strongest.mean(axis=0), strongest.max(axis=0)
                z = mean @ net.mean_w + top @ net.max_w + net.out[0]
                d = (1 / (1 + np.exp(-z)) - labels[i]) * weight[float(labels[i])] / len(batch)
                grads[2] += d * mean
                grads[3] += d * top
                grads[4] += d
                g = np.repeat((d * net.mean_w / k)[None], k, 0)
                g[best, np.arange(FILTERS)] += d * net.max_w
                g *= raw > 0
                grads[1] += g.sum(axis=0)
                places = where + (np.arange(k) * STEP)[:, None]
                columns = np.broadcast_to(np.arange(FILTERS), places.shape)
                for j in range(WIDTH):
                    np.add.at(grads[0][j], (b[places + j], columns), g)
            step += 1
            rate = RATE * min(1.0, step / 20)
            for w, grad, (m, v) in zip(net.weights(), grads, state, strict=True):
                m += 0.1 * (grad - m)
                v += 0.01 * (grad * grad - v)
                w -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-8)
    return net


def remainder(doc_id):
    """crc32 of the id as text, modulo 3: rows with 1 are held out."""
    return F.crc32(doc_id.cast("string").cast("binary")) % 3


def fit(docs: DataFrame, labels: DataFrame, rows: int = SAMPLE_ROWS, most_bytes: int = SAMPLE_BYTES) -> Network:
    """Learns from a bounded sample of the labelled rows that are not held out."""
    usable = labels.filter(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & (remainder(F.col("doc_id")) != 1))
    picked = usable.select("doc_id", "quality").orderBy(F.xxhash64("doc_id"), "doc_id", "quality").limit(rows)
    pool = docs.select("doc_id", F.coalesce(docs["text"].cast("string"), F.lit("")).cast("binary").alias("data"))
    # Of rows that share an id the shortest text counts, so that what comes to the driver is bounded by the sample.
    held = pool.join(F.broadcast(picked), "doc_id").withColumn("n", F.octet_length("data"))
    sizes = held.groupBy("doc_id").agg(F.min("quality").alias("quality"), F.min("n").alias("n")).collect()
    chosen, used = {}, 0
    for r in sorted(sizes, key=lambda r: (r["doc_id"] * 2654435761 % (1 << 32), r["n"])):
        if r["doc_id"] not in chosen and used + r["n"] <= most_bytes:
            chosen[r["doc_id"]] = r["quality"]
            used += r["n"]
    if not chosen:
        return train([], np.zeros(0))
    ids = docs.sparkSession.createDataFrame(pa.table({"doc_id": pa.array(sorted(chosen), pa.int64())}))
    texts = dict(pool.join(F.broadcast(ids), "doc_id").groupBy("doc_id").agg(F.min(F.struct(F.octet_length("data").alias("n"), "data"))["data"]).collect())
    order = sorted(texts)
    return train([bytes(texts[i]) for i in order], np.array([chosen[i] for i in order]))


def score_documents(docs: DataFrame, net: Network) -> DataFrame:
    """doc_id and score; only the text is looked at."""
    shared = docs.sparkSession.sparkContext.broadcast(net)  # of a fixed size

    def run(batches):
        pairs = None
        for batch in batches:
            pairs = pairs or shared.value.pairs()
            got = [score(x.as_py(), shared.value, pairs) for x in batch.column(1)]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(got, pa.float64())], ["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    return docs.select("doc_id", docs["text"].cast("string").alias("text")).mapInArrow(run, f"doc_id {kind}, score double")


def op1_quality_classifier(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    scored = score_documents(docs, fit(docs, table(spark, sf_dir, "labels")))
    return scored.select(
        "doc_id", F.coalesce(remainder(F.col("doc_id")) == 1, F.lit(False)).alias("held_out"), "score", (F.col("score") >= 0.5).cast("int").alias("predicted")
    )


QUERIES = {"op1_quality_classifier": op1_quality_classifier}
