"""Quality classifier by attention-based multiple-instance learning.

A document is a bag of passages (64 words each, to the end of the text).  Every passage is encoded from counts over its
bytes and words; gated attention, learned from document labels only, weighs the encoded passages; the weighted sum is
classified.  The model is fitted on the driver from a bounded sample of labelled documents (``train_docs``, the ones with
the smallest hash of their id) and applied to all texts in Arrow batches.

Defined cases: null and empty texts are one passage without words and get a score; labels of a document that disagree
count as 1 if any is 1, null labels are ignored; without labelled rows of both classes the score is the share of
label 1 (0.5 without any); rows that repeat get the same score; an empty table gives no rows.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from mvcube.llm import textops as T
from mvcube.llm.shared import documents

PASSAGE_WORDS = 64
TRAIN_DOCS = 4000
BUCKETS = 32
THRESHOLD = 0.3
HIDDEN, GATE, EPOCHS, LEARNING_RATE, DECAY = 24, 12, 200, 0.03, 1e-4

# Byte classes: upper case, lower case, digits, sentence marks, other marks, bytes of longer characters, line ends.
_CLASS = np.full(256, 7, np.uint8)
for _i, _chars in enumerate((range(65, 91), range(97, 123), range(48, 58), b".,;:'\"-", b"!?#$%&*@+=<>/\\|~^_()[]{}`", range(128, 256), b"\n")):
    _CLASS[list(_chars)] = _i
N_CLASSES = 7
DENSE = N_CLASSES + 6


def passage_features(column: pa.Array, words: int = PASSAGE_WORDS) -> tuple[np.ndarray, np.ndarray]:
    """(a row of features per passage, first passage of each text)."""
    raw, off = T.buffers(column)
    starts, ends, hashes, first = T.words(raw, off)
    n = np.diff(first)
    bags = np.maximum(1, -(-n // words))
    bag_first = np.concatenate(([0], np.cumsum(bags)))
    total = int(bag_first[-1])
    if not len(hashes):
        return np.zeros((total, DENSE + BUCKETS), np.float32), bag_first
    doc = T.segment_ids(first)
    in_doc = np.arange(len(hashes)) - first[doc]
    passage = bag_first[doc] + in_doc // words
    size = np.maximum(np.bincount(passage, minlength=total), 1)
    length = (ends - starts).astype(np.float64)
    bytes_ = np.maximum(np.bincount(passage, length, total), 1)
    out = np.zeros((total, DENSE + BUCKETS), np.float32)
    kinds = _CLASS[raw]
    stops = np.append(starts[1:], len(raw))
    for c in range(N_CLASSES):
        sums = np.concatenate(([0], np.cumsum(kinds == c, dtype=np.int64)))
        out[:, c] = np.bincount(passage, sums[stops] - sums[starts], total) / bytes_
    same = np.zeros(len(hashes), bool)
    same[1:] = (hashes[1:] == hashes[:-1]) & (in_doc[1:] > 0)
    key = T.ngrams(hashes, 3) if len(hashes) > 2 else hashes
    _, once = np.unique(key ^ T.mix(doc.astype(np.uint64)), return_index=True)
    again = np.ones(len(hashes), bool)
    again[once] = False
    again &= in_doc < n[doc] - 2
    out[:, N_CLASSES] = np.bincount(passage, length, total) / size / 10
    out[:, N_CLASSES + 1] = np.sqrt(np.bincount(passage, length * length, total) / size) / 10
    out[:, N_CLASSES + 2] = np.bincount(passage, same, total) / size
    out[:, N_CLASSES + 3] = np.bincount(passage, again, total) / size
    out[:, N_CLASSES + 4] = np.log1p(np.bincount(passage, minlength=total)) / 4
    out[:, N_CLASSES + 5] = (np.bincount(passage, minlength=total) == 0)
    buckets = np.bincount(passage * BUCKETS + (hashes >> np.uint64(59)).astype(np.int64), minlength=total * BUCKETS).reshape(total, BUCKETS)
    out[:, DENSE:] = np.sqrt(buckets / size[:, None])
    return out, bag_first


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 0.5 * (np.tanh(0.5 * x) + 1)


@dataclass
class AttentionMil:
    """Passage encoder, gated attention and classifier; ``prior`` is the score where nothing could be learned."""

    mean: np.ndarray
    scale: np.ndarray
    w: dict[str, np.ndarray] | None
    prior: float

    def forward(self, x: np.ndarray, first: np.ndarray) -> dict[str, np.ndarray]:
        w, starts = self.w, first[:-1]
        bag = T.segment_ids(first)
        h = np.tanh(x @ w["enc"] + w["enc_b"])
        t, u = np.tanh(h @ w["v"]), _sigmoid(h @ w["u"])
        s = (t * u) @ w["gate"]
        e = np.exp(s - np.maximum.reduceat(s, starts)[bag])
        a = e / np.add.reduceat(e, starts)[bag]
        z = np.add.reduceat(a[:, None] * h, starts)
        return {"bag": bag, "h": h, "t": t, "u": u, "a": a, "z": z, "p": _sigmoid(z @ w["out"] + w["out_b"][0])}

    def gradients(self, x: np.ndarray, first: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        """Gradients of the mean cross entropy."""
        w, starts, f = self.w, first[:-1], self.forward(x, first)
        g = ((f["p"] - y) / len(y)).astype(x.dtype)
        per = g[f["bag"]]
        da = per * (f["h"] @ w["out"])
        ds = f["a"] * (da - np.add.reduceat(f["a"] * da, starts)[f["bag"]])
        gated = ds[:, None] * w["gate"]
        dv, du = gated * f["u"] * (1 - f["t"] ** 2), gated * f["t"] * f["u"] * (1 - f["u"])
        dh = (f["a"] * per)[:, None] * w["out"] + dv @ w["v"].T + du @ w["u"].T
        de = dh * (1 - f["h"] ** 2)
        return {"enc": x.T @ de, "enc_b": de.sum(axis=0), "v": f["h"].T @ dv, "u": f["h"].T @ du, "gate": (f["t"] * f["u"]).T @ ds, "out": f["z"].T @ g, "out_b": np.array([g.sum()])}

    def scores(self, features: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """(score of each document, attention of each passage)."""
        if len(first) < 2:
            return np.zeros(0), np.zeros(0)
        if self.w is None:
            return np.full(len(first) - 1, self.prior), np.repeat(1 / np.diff(first), np.diff(first))
        got = self.forward(((features - self.mean) / self.scale).astype(np.float32), first)
        return got["p"].astype(np.float64), got["a"].astype(np.float64)


def fit(features: np.ndarray, first: np.ndarray, labels: np.ndarray, epochs: int = EPOCHS, seed: int = 7) -> AttentionMil:
    """Full-batch Adam on the labels of the documents."""
    prior = float(labels.mean()) if len(labels) else 0.5
    mean = features.mean(axis=0) if len(features) else np.zeros(DENSE + BUCKETS)
    scale = features.std(axis=0) + 1e-3 if len(features) else np.ones(DENSE + BUCKETS)
    if len(np.unique(labels)) < 2:
        return AttentionMil(mean, scale, None, prior)
    rng = np.random.default_rng(seed)
    d = features.shape[1]
    w = {"enc": rng.normal(0, d**-0.5, (d, HIDDEN)), "enc_b": np.zeros(HIDDEN), "v": rng.normal(0, HIDDEN**-0.5, (HIDDEN, GATE)), "u": rng.normal(0, HIDDEN**-0.5, (HIDDEN, GATE)), "gate": rng.normal(0, GATE**-0.5, GATE), "out": rng.normal(0, HIDDEN**-0.5, HIDDEN), "out_b": np.array([np.log(prior / (1 - prior))])}
    w = {k: p.astype(np.float32) for k, p in w.items()}
    model = AttentionMil(mean, scale, w, prior)
    x, y = ((features - mean) / scale).astype(np.float32), labels.astype(np.float32)
    m1, m2 = {k: np.zeros_like(p) for k, p in w.items()}, {k: np.zeros_like(p) for k, p in w.items()}
    for epoch in range(1, epochs + 1):
        grads = model.gradients(x, first, y)
        for k, p in w.items():
            grad = grads[k] + DECAY * p * (k not in ("enc_b", "out_b"))
            m1[k] = 0.9 * m1[k] + 0.1 * grad
            m2[k] = 0.999 * m2[k] + 0.001 * grad * grad
            p -= LEARNING_RATE * (m1[k] / (1 - 0.9**epoch)) / (np.sqrt(m2[k] / (1 - 0.999**epoch)) + 1e-8)
    return model


def held_out(id_col: str = "doc_id") -> F.Column:
    return F.coalesce(F.crc32(F.col(id_col).cast("string").cast("binary")) % 5 == 0, F.lit(False))


def fit_from_tables(docs: DataFrame, labels: DataFrame, train_docs: int = TRAIN_DOCS) -> AttentionMil:
    """The classifier from at most ``train_docs`` labelled rows outside the held-out fold."""
    known = labels.where(F.col("quality").isNotNull() & ~held_out()).groupBy(F.col("doc_id").alias("label_id")).agg(F.max("quality").alias("quality"))
    picked = known.join(docs.select(F.col("doc_id").alias("label_id")).distinct(), "label_id", "left_semi").orderBy(F.xxhash64("label_id"), "label_id").limit(train_docs)
    rows = docs.select("doc_id", "text").join(F.broadcast(picked), F.col("doc_id") == F.col("label_id")).select("doc_id", "text", "quality")

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in T.slices(batches, "text"):
            x, first = passage_features(batch.column(1))
            blobs = [x[a:b].tobytes() for a, b in zip(first, first[1:], strict=False)]
            yield pa.RecordBatch.from_arrays([batch.column(0).cast(pa.int64()), batch.column(2).cast(pa.int64()), pa.array(blobs, pa.binary())], ["doc_id", "quality", "features"])

    got = sorted(((r["doc_id"], r["quality"], r["features"]) for r in rows.mapInArrow(kernel, "doc_id long, quality long, features binary").toLocalIterator()), key=lambda r: (r[0], r[2]))
    parts = [np.frombuffer(r[2], np.float32).reshape(-1, DENSE + BUCKETS) for r in got]
    first = np.concatenate(([0], np.cumsum([len(p) for p in parts]))).astype(np.int64)
    x = np.concatenate(parts) if parts else np.zeros((0, DENSE + BUCKETS), np.float32)
    return fit(x, first, np.array([r[1] for r in got], np.int64))


def score_quality(docs: DataFrame, model: AttentionMil, id_col: str = "doc_id", text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, score, predicted, n_passages, top_passage (the one with most attention), top_weight."""
    kind = docs.schema[id_col].dataType.simpleString()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in T.slices(batches, "text"):
            x, first = passage_features(batch.column(1))
            p, a = model.scores(x, first)
            best = np.maximum.reduceat(a, first[:-1])
            top = np.minimum.reduceat(np.where(a == best[T.segment_ids(first)], np.arange(len(a)), len(a)), first[:-1]) - first[:-1]
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(p), pa.array((p >= threshold).astype(np.int32)), pa.array(np.diff(first)), pa.array(top), pa.array(best)], ["doc_id", "score", "predicted", "n_passages", "top_passage", "top_weight"])

    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(kernel, f"doc_id {kind}, score double, predicted int, n_passages long, top_passage long, top_weight double")


def keep_quality(docs: DataFrame, model: AttentionMil, text_col: str = "text", threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that the model accepts, with all their columns."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in T.slices(batches, text_col):
            p, _ = model.scores(*passage_features(batch.column(batch.schema.get_field_index(text_col))))
            yield batch.filter(pa.array(p >= threshold))

    return docs.mapInArrow(kernel, docs.schema)


def op6_mil_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir)
    model = fit_from_tables(docs, spark.read.parquet(f"{sf_dir}/labels.parquet"))
    scored = score_quality(docs, model)
    return scored.withColumn("held_out", held_out())
