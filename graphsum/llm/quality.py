"""Quality classifier: attention-based multiple-instance learning over the passages of a text.

A text is a bag of passages of ``PASSAGE_WORDS`` words (whole text, the last may be shorter). Each passage is described by
character-class and repetition statistics, encoded by a tanh layer, and weighted by gated attention
(tanh branch times sigmoid branch); a logistic unit scores the weighted passage representation. Only document labels are used.

Training reads at most ``SAMPLE_ROWS`` labelled rows (the smallest by hash of doc_id) whose crc32(doc_id as text) mod
``FOLDS`` is not 0, at most ``SAMPLE_PASSAGES`` passages of each (evenly spaced). Scoring reads all passages. Inputs are the text only.
The score is the probability of label 1.

Defined cases: a null, empty or blank text is a bag of one empty passage and is scored as such; with no labelled rows, or a
single class, every score is the share of label 1 (1.0 without labels); repeated rows are scored alike; conflicting
labels of one document all count.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsum.functions.sampling import smallest_by_hash
from graphsum.llm.pieces import bounded
from graphsum.sources.shared import Shared, release_memory

FOLDS = 5
SAMPLE_ROWS = 6_000
SAMPLE_PASSAGES = 24
PASSAGE_WORDS = 64
GROUP_CHARS = 2_000_000
THRESHOLD = 0.3
HIDDEN, GATE = 16, 8
EPOCHS, BATCH, RATE, DECAY = 30, 128, 0.01, 1e-4

#: Byte classes: 0 other symbol, 1 lower case, 2 upper case, 3 digit, 4 sentence mark, 5 white space, 6 bytes beyond ASCII, 7 bracket or quote, 8 control.
_CLASS = np.zeros(256, np.uint8)
for _i in range(256):
    _c = chr(_i)
    _CLASS[_i] = 6 if _i >= 128 else 1 if _c.islower() else 2 if _c.isupper() else 3 if _c.isdigit() else 4 if _c in ".,;:" else 5 if _c.isspace() else 7 if _c in "()[]{}'\"" else 8 if _i < 32 else 0
WIDTH = 9 + 9


def describe(text: str | None, size: int = PASSAGE_WORDS, most: int | None = None) -> np.ndarray:
    """One row of statistics for each passage; all passages, or ``most`` evenly spaced ones."""
    words = (text or "").split()
    starts = range(0, max(1, len(words)), size)
    if most and len(starts) > most:
        starts = [starts[int(i)] for i in np.linspace(0, len(starts) - 1, most)]
    out = np.zeros((len(starts), WIDTH))
    for k, at in enumerate(starts):
        part = words[at : at + size]
        if not part:
            out[k, 17] = 1.0
            continue
        b = np.frombuffer(" ".join(part).encode("utf-8", "surrogatepass"), np.uint8)
        n, m = len(part), len(b)
        out[k, :9] = np.bincount(_CLASS[b], minlength=9) / m
        seen = len(set(part))
        lengths = [len(w) for w in part]
        mean = sum(lengths) / n
        out[k, 9] = seen / n
        out[k, 10] = sum(map(str.__eq__, part, part[1:])) / n
        out[k, 11] = mean / 10
        out[k, 12] = (sum(x * x for x in lengths) / n - mean * mean) ** 0.5 / 10
        out[k, 13] = sum(x == 1 for x in lengths) / n
        out[k, 14] = sum(not w[-1].isalnum() for w in part) / n
        out[k, 15] = min(max(lengths), 60) / 60
        out[k, 16] = min(n, size) / size
    return out


class Attention:
    """Gated attention over passages; trained with Adam on the logistic loss."""

    def __init__(self, mean, scale, p, base: float):
        self.mean, self.scale, self.p, self.base = mean, scale, p, base

    def _forward(self, x, first, owner):
        p = self.p
        h = np.tanh(x @ p["W"] + p["b"])
        t, s = np.tanh(h @ p["V"]), 1 / (1 + np.exp(-(h @ p["U"])))
        e = (t * s) @ p["w"]
        e = np.exp(e - np.maximum.reduceat(e, first)[owner])
        a = e / np.add.reduceat(e, first)[owner]
        z = np.add.reduceat(a[:, None] * h, first, axis=0)
        return h, t, s, a, z, 1 / (1 + np.exp(-(z @ p["o"] + p["c"])))

    def score(self, bags: list[np.ndarray]) -> np.ndarray:
        if not bags:
            return np.empty(0)
        if self.p is None:
            return np.full(len(bags), self.base)
        n = np.array([len(b) for b in bags])
        x = np.clip((np.concatenate(bags) - self.mean) / self.scale, -6, 6)
        return self._forward(x, np.cumsum(n) - n, np.repeat(np.arange(len(n)), n))[-1]

    @classmethod
    def fit(cls, bags: list[np.ndarray], y: np.ndarray, seed: int = 3) -> Attention:
        base = float(y.mean()) if len(y) else 1.0
        if len(set(y.tolist())) < 2:
            return cls(None, None, None, base)
        rng = np.random.default_rng(seed)
        flat = np.concatenate(bags)
        mean, scale = flat.mean(0), flat.std(0) + 1e-3
        bags = [np.clip((b - mean) / scale, -6, 6) for b in bags]
        d = flat.shape[1]
        shapes = {"W": (d, HIDDEN), "b": (HIDDEN,), "V": (HIDDEN, GATE), "U": (HIDDEN, GATE), "w": (GATE,), "o": (HIDDEN,), "c": ()}
        p = {k: rng.normal(0, 1 / np.sqrt(s[0]), s) if s and k not in "b" else np.zeros(s) for k, s in shapes.items()}
        model = cls(mean, scale, p, base)
        m1, m2, step = {k: np.zeros(s) for k, s in shapes.items()}, {k: np.zeros(s) for k, s in shapes.items()}, 0
        for epoch in range(EPOCHS):
            order = rng.permutation(len(bags))
            for at in range(0, len(order), BATCH):
                pick = order[at : at + BATCH]
                n = np.array([len(bags[i]) for i in pick])
                x, first, owner = np.concatenate([bags[i] for i in pick]), np.cumsum(n) - n, np.repeat(np.arange(len(n)), n)
                h, t, s, a, z, out = model._forward(x, first, owner)
                g = (out - y[pick]) / len(pick)
                dz = g[:, None] * p["o"]
                da = (dz[owner] * h).sum(1)
                de = a * (da - np.add.reduceat(a * da, first)[owner])
                dt, ds = de[:, None] * p["w"] * s * (1 - t * t), de[:, None] * p["w"] * t * s * (1 - s)
                dh = (a[:, None] * dz[owner] + dt @ p["V"].T + ds @ p["U"].T) * (1 - h * h)
                grad = {"o": z.T @ g, "c": g.sum(), "w": (t * s).T @ de, "V": h.T @ dt, "U": h.T @ ds, "W": x.T @ dh, "b": dh.sum(0)}
                step += 1
                rate = RATE * min(1.0, 2 * (1 - epoch / EPOCHS))
                for k in p:
                    gk = grad[k] + DECAY * p[k]
                    m1[k] = 0.9 * m1[k] + 0.1 * gk
                    m2[k] = 0.999 * m2[k] + 0.001 * gk * gk
                    p[k] = p[k] - rate * (m1[k] / (1 - 0.9**step)) / (np.sqrt(m2[k] / (1 - 0.999**step)) + 1e-8)
        return model


def held_out(doc_id: Column) -> Column:
    return F.coalesce(F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(FOLDS)) == 0, F.lit(False))


def _bags(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in batches:
        bags = [describe(t, most=SAMPLE_PASSAGES).astype(np.float32).tobytes() for t in batch.column(0).to_pylist()]
        yield pa.RecordBatch.from_arrays([pa.array(bags, pa.binary()), batch.column(1)], ["bag", "quality"])


def fit(docs: DataFrame, labels: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Attention:
    """``docs`` has doc_id and text, ``labels`` doc_id and quality (0 or 1; others are ignored)."""
    known = labels.where(F.col("quality").isin(0, 1) & F.col("doc_id").isNotNull() & ~held_out(F.col("doc_id"))).select("doc_id", F.col("quality").cast("int").alias("quality"))
    few = smallest_by_hash(known, ["doc_id", "quality"], sample_rows)
    rows = docs.select("doc_id", "text").join(F.broadcast(few), "doc_id").select("text", "quality").mapInArrow(_bags, "bag binary, quality int").collect()
    rows = sorted(rows, key=lambda r: (bytes(r["bag"]), r["quality"]))[: 2 * sample_rows]
    bags = [np.frombuffer(r["bag"], np.float32).reshape(-1, WIDTH).astype(np.float64) for r in rows]
    return Attention.fit(bags, np.array([r["quality"] for r in rows], np.float64))


def _scorer(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for part in bounded(batch, GROUP_CHARS):
                s = shared.value.score([describe(t) for t in part.column(1).to_pylist()])
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(s, pa.float64())], ["doc_id", "score"])
        release_memory()

    return run


def score(docs: DataFrame, model: Attention, threshold: float = THRESHOLD) -> DataFrame:
    """Per row of ``docs``: ``doc_id, held_out, score, predicted``."""
    shared = Shared(docs.sparkSession, model)
    out = docs.select(F.col("doc_id").cast("long"), "text").mapInArrow(_scorer(shared), "doc_id long, score double")
    return out.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= threshold).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Attention, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of ``docs`` that the model does not reject, all columns kept, in one pass over the text."""
    shared = Shared(docs.sparkSession, model)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            at = batch.schema.get_field_index("text")
            text = batch.column(at)
            for part in bounded(pa.RecordBatch.from_arrays([pa.array(range(batch.num_rows)), text], ["i", "text"]), GROUP_CHARS):
                s = shared.value.score([describe(t) for t in part.column(1).to_pylist()])
                yield batch.take(part.column(0).filter(pa.array(s >= threshold)))
        release_memory()

    return docs.mapInArrow(run, docs.schema)
