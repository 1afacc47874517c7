"""Quality classifier: a factorisation machine over hashed words, structure statistics and size metadata.

score = sigmoid(w0 + w.x + 1/2 sum_f ((v_f.x)^2 - (v_f^2).(x^2))): all pairwise interactions through rank-RANK
factors, in time linear in the features by the sum-of-squares identity.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import appended, chunks, mix, word_hashes

BUCKETS, RANK = 4096, 8
_U = np.uint64


def _classes() -> np.ndarray:
    """Which counts of bytes make each ratio."""
    sets = [
        [b for b in range(256) if 97 <= b <= 122 or b >= 128], range(65, 91), range(48, 58), [10], [32], b".", b",", b"!?", b"|", b"#$%&*@^~", b"<>{}[]()=;", b"/\\:_-", b"\"'",
    ]
    out = np.zeros((256, len(sets)), np.float64)
    for k, s in enumerate(sets):
        out[list(s), k] = 1
    return out


_CLASSES = _classes()
STATS = _CLASSES.shape[1] + 11
WIDTH = BUCKETS + STATS


def _wide(words: np.ndarray, stats: np.ndarray) -> np.ndarray:
    """Feature rows of presence bits (scaled to length one) and statistics."""
    words = words.astype(np.float32)
    words /= np.sqrt(np.maximum(words.sum(axis=1, keepdims=True), 1))
    return np.hstack([words, stats])


def _found(texts: list[bytes | None]) -> tuple[np.ndarray, np.ndarray]:
    """For each text: which hashed words it holds (bool), and its statistics (float32)."""
    hashes, offsets = word_hashes(texts)
    counts = np.diff(offsets)
    n = len(texts)
    owner = np.repeat(np.arange(n), counts)
    words = np.zeros(n * BUCKETS, bool)
    words[owner * BUCKETS + (hashes >> _U(52)).astype(np.int64)] = True
    words = words.reshape(n, BUCKETS)
    pairs = mix(hashes[:-1] * _U(0x9E3779B97F4A7C15) + hashes[1:]) if len(hashes) > 1 else hashes[:0]
    stats = np.zeros((n, STATS), np.float64)
    for i, text in enumerate(texts):
        if not text:
            continue
        raw = np.frombuffer(text, np.uint8)
        size, a, b = len(raw), offsets[i], offsets[i + 1]
        k = _CLASSES.shape[1]
        stats[i, :k] = np.bincount(raw, minlength=256) @ _CLASSES / size
        many = max(b - a, 1)
        _, seen = np.unique(hashes[a:b], return_counts=True)
        lines = text.split(b"\n")
        stats[i, k:] = (
            np.log1p(size), np.log1p(many), size / many, len(seen) / many, (seen.max() if len(seen) else 0) / many,
            len(np.unique(pairs[a:max(b - 1, a)])) / max(many - 1, 1), np.log1p(len(lines)), len(set(lines)) / len(lines),
            np.log1p(size / len(lines)), float(text[:1].isupper()), float((hashes[a:b - 1] == hashes[a + 1:b]).sum()) / many if b - a > 1 else 0.0,
        )
    return words, stats.astype(np.float32)


def features(texts: list[bytes | None]) -> np.ndarray:
    """One float32 row a text: presence of its hashed words (scaled to length one), then its statistics."""
    return _wide(*_found(texts))


@dataclass
class Machine:
    bias: float
    linear: np.ndarray
    factors: np.ndarray
    mean: np.ndarray
    scale: np.ndarray

    def scaled(self, x: np.ndarray) -> np.ndarray:
        x = x.copy()
        x[:, BUCKETS:] = np.clip((x[:, BUCKETS:] - self.mean) / self.scale, -4, 4) / np.sqrt(STATS)
        return x

    def scores(self, x: np.ndarray) -> np.ndarray:
        x = self.scaled(x)
        crossed = ((x @ self.factors) ** 2).sum(axis=1) - (x * x) @ (self.factors**2).sum(axis=1)
        raw = self.bias + x @ self.linear + 0.5 * crossed
        return 1 / (1 + np.exp(-np.clip(raw.astype(np.float64), -40, 40)))


def fit(words: np.ndarray, stats: np.ndarray, y: np.ndarray, rounds: int = 40, batch: int = 256, rate: float = 0.05, decay: float = 1e-5, seed: int = 5) -> Machine:
    """Adam on the logistic loss over shuffled batches; both labels weigh the same. ``words`` are packed presence
    bits, widened a batch at a time, so that the sample takes half a kilobyte a row."""
    rng = np.random.default_rng(seed)
    mean, scale = stats.mean(axis=0), stats.std(axis=0) + 1e-6
    model = Machine(0.0, np.zeros(WIDTH, np.float32), (rng.standard_normal((WIDTH, RANK)) * 0.05).astype(np.float32), mean, scale)
    weight = np.where(y == 1, 0.5 / max((y == 1).mean(), 1e-6), 0.5 / max((y == 0).mean(), 1e-6)).astype(np.float32)
    state = [np.zeros(WIDTH, np.float32), np.zeros(WIDTH, np.float32), np.zeros((WIDTH, RANK), np.float32), np.zeros((WIDTH, RANK), np.float32)]
    step = 0
    for turn in range(rounds):
        now = rate * (1 - turn / rounds)
        for part in np.array_split(rng.permutation(len(y)), max(1, len(y) // batch)):
            step += 1
            b, t = model.scaled(_wide(np.unpackbits(words[part], axis=1), stats[part])), y[part]
            sums = b @ model.factors
            squared = b * b
            raw = model.bias + b @ model.linear + 0.5 * ((sums**2).sum(axis=1) - squared @ (model.factors**2).sum(axis=1))
            error = (1 / (1 + np.exp(-np.clip(raw, -30, 30))) - t) * weight[part] / len(part)
            model.bias -= now * float(error.sum())
            grads = (b.T @ error + decay * model.linear, b.T @ (sums * error[:, None]) - model.factors * (squared.T @ error)[:, None] + decay * model.factors)
            for g, p, m, v in ((grads[0], model.linear, state[0], state[1]), (grads[1], model.factors, state[2], state[3])):
                m += 0.1 * (g - m)
                v += 0.01 * (g * g - v)
                p -= now * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.99**step)) + 1e-6)
    return model


def _rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        texts = batch.column(0).to_pylist()
        for a, b in chunks([len(t or b"") for t in texts], 1 << 19):
            words, stats = _found(texts[a:b])
            packed = [w.tobytes() + x.tobytes() for w, x in zip(np.packbits(words, axis=1), stats, strict=True)]
            yield pa.RecordBatch.from_arrays([pa.array(packed, pa.binary()), batch.column(1)[a:b], batch.column(2)[a:b]], ["x", "label", "h"])


def train(docs: DataFrame, labels: DataFrame, allowed=None, sample: int = 3000, target: str = "quality") -> Machine | None:
    """Fit on at most ``sample`` labelled documents of each label, chosen by a hash of the id among those for which ``allowed``
    holds; only their features leave the executors. None if there are no labels."""
    marked = labels.filter(F.col(target).isin(0, 1) & F.col("doc_id").isNotNull() & (F.lit(True) if allowed is None else allowed))
    marked = marked.groupBy(F.col("doc_id").cast("long").alias("labelled")).agg(F.max(target).cast("int").alias("label"))
    sizes = {r["label"]: r["n"] for r in marked.groupBy("label").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return None
    h = F.pmod(F.xxhash64("labelled", F.lit(3)), F.lit(1 << 30))
    chosen = marked.withColumn("h", h).filter(" OR ".join(f"(label = {k} AND h < {int(min(1.0, 1.1 * sample / n) * (1 << 30))})" for k, n in sizes.items()))
    texts = docs.select(F.col("doc_id").cast("long").alias("labelled"), F.col("text").cast("binary").alias("text")).join(F.broadcast(chosen), "labelled")  # its size is bounded by ``sample``
    found = texts.select("text", "label", "h").mapInArrow(_rows, "x binary, label int, h long")
    found = found.withColumn("r", F.expr("row_number() OVER (PARTITION BY label ORDER BY h)")).filter(F.col("r") <= sample)
    got = sorted((r["label"], r["h"], bytes(r["x"])) for r in found.select("x", "label", "h").collect())
    if not got:
        return None
    rows = np.frombuffer(b"".join(r for _, _, r in got), np.uint8).reshape(len(got), -1)
    words, stats = rows[:, :BUCKETS // 8], np.ascontiguousarray(rows[:, BUCKETS // 8:]).view(np.float32)
    return fit(words, stats, np.array([label for label, _, _ in got], np.float32))


def score(docs: DataFrame, model: Machine | None, text: str = "text") -> DataFrame:
    """Adds ``score double`` and ``predicted int`` (1 if the score is 0.5 or more) to every row.

    Null text is empty; empty texts get the score of their (zero) features; without a model all scores are 0.5.
    Whole texts are read; columns of these names are replaced, others pass.
    """
    out, schema = appended(docs, {"score": "double", "predicted": "int"})
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        machine = shared.value
        for batch in batches:
            column = batch.column(batch.schema.get_field_index(text))
            texts = column.cast(pa.binary()).to_pylist()
            for a, b in chunks([len(t or b"") + 4096 for t in texts], 1 << 20):
                got = np.full(b - a, 0.5) if machine is None else machine.scores(features(texts[a:b]))
                yield pa.RecordBatch.from_arrays([*(c[a:b] for c in batch.columns), pa.array(got), pa.array((got >= 0.5).astype(np.int32))], [*batch.schema.names, "score", "predicted"])

    return out.mapInArrow(run, schema)
