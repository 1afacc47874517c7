"""Language ID by a string kernel: presence of byte n-grams of all orders up to ORDERS (a blended spectrum), Nystrom
landmarks, and one-versus-rest kernel ridge regression, scored by batched matrix products."""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ._shared import appended

ORDERS, BITS = 4, 14
SIZE = 1 << BITS
UNKNOWN = "und"
_LETTER = regex.compile(r"\p{L}")  # the rule that training goes by, too
_STEPS = (np.uint32(0x01000193), np.uint32(0x9E3779B1))


def _plain() -> bytes:
    """Bytes that aren't of letters become spaces."""
    return bytes(b if chr(b).isalpha() or b >= 128 else 32 for b in range(256))


_PLAIN = _plain()


def presence(text: str) -> np.ndarray:
    """One bit for every hashed n-gram of 1 to ORDERS bytes that the lower-cased whole text holds; runs of
    characters other than letters count as one space."""
    raw = b" " + b" ".join(text.lower().encode("utf-8", "replace").translate(_PLAIN).split()) + b" "
    codes = np.frombuffer(raw, np.uint8).astype(np.uint32)
    out = np.zeros(SIZE, bool)
    rolled = codes + np.uint32(1)
    for n in range(1, ORDERS + 1):
        if n > 1:
            rolled = rolled[:-1] * _STEPS[0] + codes[n - 1:] + np.uint32(1)
        out[(rolled * _STEPS[1] + np.uint32(n * 7919)) * np.uint32(0x85EBCA6B) >> np.uint32(32 - BITS)] = True
    return out


@dataclass
class KernelModel:
    languages: list[str]
    landmarks: np.ndarray  # float32, a row a landmark, scaled to length one
    weights: np.ndarray  # landmark kernel values and a constant -> a score for each language
    least: float = -np.inf  # a text whose best language scores less is in none of them

    def scores(self, bits: np.ndarray) -> np.ndarray:
        rows = bits.astype(np.float32)
        size = np.sqrt(np.maximum(rows.sum(axis=1, keepdims=True), 1))
        kernel = (rows @ self.landmarks.T) / size
        return np.hstack([kernel, np.ones((len(rows), 1), np.float32)]) @ self.weights


def fit(bits: np.ndarray, languages: list[str], landmarks: int = 96, ridge: float = 1e-2) -> KernelModel:
    """Nystrom approximation on ``landmarks`` rows dealt over the languages, then ridge regression to -1 and 1."""
    names = sorted(set(languages))
    label = np.array([names.index(x) for x in languages])
    rows = bits.astype(np.float32)
    rows /= np.sqrt(np.maximum(rows.sum(axis=1, keepdims=True), 1))
    by_turn = sorted(range(len(label)), key=lambda i: (int((label[:i] == label[i]).sum()), label[i]))
    chosen = rows[by_turn[:landmarks]]
    values, vectors = np.linalg.eigh((chosen @ chosen.T).astype(np.float64))
    values = np.maximum(values, 1e-6)
    whiten = vectors / np.sqrt(values)
    design = np.hstack([(rows @ chosen.T).astype(np.float64) @ whiten, np.ones((len(rows), 1))])
    target = np.where(label[:, None] == np.arange(len(names)), 1.0, -1.0)
    # every language weighs the same
    weight = np.sqrt(1.0 / np.bincount(label, minlength=len(names)))[label][:, None]
    a, y = design * weight, target * weight
    solved = np.linalg.solve(a.T @ a + ridge / len(names) * np.eye(a.shape[1]), a.T @ y)
    full = np.vstack([whiten @ solved[:-1], solved[-1:]])
    return KernelModel(names, np.ascontiguousarray(chosen), full.astype(np.float32))


def least_score(bits: np.ndarray, languages: list[str], landmarks: int = 96, lost: float = 0.001) -> float:
    """The score that all but ``lost`` of the rightly told rows reach when a model of the other half of the rows tells
    them, but at most a third of the way from all languages being level (the scores' sum is fixed) to a sure 1. Minus
    infinity if a half lacks a language. With one language every text scores 1, so none is rejected."""
    label = np.array(languages)
    half = np.zeros(len(label), int)
    for name in set(languages):
        mine = np.flatnonzero(label == name)
        half[mine] = np.arange(len(mine)) % 2
    if len(set(label[half == 1])) < len(set(languages)):
        return -np.inf
    reached = []
    for told in (0, 1):
        model = fit(bits[half != told], label[half != told].tolist(), landmarks)
        raw = model.scores(bits[half == told])
        right = np.array(model.languages)[raw.argmax(axis=1)] == label[half == told]
        reached.append(raw.max(axis=1)[right])
    found = np.concatenate(reached)
    level = 2 / len(set(languages)) - 1
    return min(float(np.quantile(found, lost, method="lower")), level + (1 - level) / 3) if len(found) else -np.inf


def _bits(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        packed = [np.packbits(presence(t)).tobytes() for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(packed, pa.binary()), batch.column(2)], ["lang", "bits", "h"])


def train(docs: DataFrame, allowed=None, per_language: int = 256, landmarks: int = 96) -> KernelModel | None:
    """Fit on a bounded sample: at most ``per_language`` rows of each non-null ``lang`` (chosen by a hash of the id,
    among rows for which ``allowed`` holds and whose text has letters). Only presence bits leave the executors.
    None if there is no such row."""
    rows = docs.filter(F.col("lang").isNotNull() & F.col("text").isNotNull() & (F.lit(True) if allowed is None else allowed))
    sizes = rows.groupBy("lang").agg(F.count("*").alias("n"))
    drawn = rows.select("lang", "text", F.xxhash64("doc_id", F.lit(11)).alias("h")).join(F.broadcast(sizes), "lang")
    drawn = drawn.filter(F.pmod("h", F.lit(1 << 30)) < F.least(F.lit(1.0), (2.0 * per_language + 32) / F.col("n")) * (1 << 30))
    drawn = drawn.filter(F.col("text").rlike(r"\p{L}")).select("lang", "text", "h")
    found = drawn.mapInArrow(_bits, "lang string, bits binary, h long")
    found = found.withColumn("r", F.expr("row_number() OVER (PARTITION BY lang ORDER BY h, bits)")).filter(F.col("r") <= per_language)
    got = sorted((r["lang"], r["r"], bytes(r["bits"])) for r in found.select("lang", "r", "bits").collect())
    if not got:
        return None
    bits = np.unpackbits(np.array([np.frombuffer(b, np.uint8) for _, _, b in got]), axis=1).astype(bool)
    languages = [x for x, _, _ in got]
    model = fit(bits, languages, landmarks)
    model.least = least_score(bits, languages, landmarks)
    return model


def identify(docs: DataFrame, model: KernelModel | None, text: str = "text", block: int = 128, reject: bool = False) -> DataFrame:
    """Adds ``lang_pred`` and ``score`` (0 to 1: how far the best language leads, 0.5 if all are level) to every row.

    Null texts and texts without a letter are ``und`` with score 0, and so is everything if nothing could be learned.
    With ``reject``, texts whose best language scores less than the model's ``least`` are ``und`` with score 0, too.
    Whole texts are read; ties go to the first language by name; columns of these names are replaced, others pass.
    """
    out, schema = appended(docs, {"lang_pred": "string", "score": "double"})
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        known = shared.value
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index(text)).to_pylist()
            names, scores = [UNKNOWN] * len(texts), np.zeros(len(texts))
            ask = [i for i, t in enumerate(texts) if known is not None and t and _LETTER.search(t)]
            for a in range(0, len(ask), block):
                part = ask[a:a + block]
                raw = known.scores(np.array([presence(texts[i]) for i in part]))
                best = raw.argmax(axis=1)
                top = raw[np.arange(len(part)), best]
                raw[np.arange(len(part)), best] = -np.inf
                second = raw.max(axis=1) if raw.shape[1] > 1 else np.full(len(part), -1.0)
                for i, b, s, claimed in zip(part, best, np.clip(0.5 + (top - second) / 4, 0, 1), top >= known.least, strict=True):
                    if claimed or not reject:
                        names[i], scores[i] = known.languages[b], s
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(names, pa.string()), pa.array(scores)], [*batch.schema.names, "lang_pred", "score"])

    return out.mapInArrow(run, schema)
