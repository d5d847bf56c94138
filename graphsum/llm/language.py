"""Language identification by hierarchical discrimination.

First a linear classifier over families (linear support vector machines, one against all), then, inside the predicted family, one-versus-one linear
support vector machines trained by dual coordinate descent on the hinge loss; votes decide, margins break ties. Features of
a whole text: hashed counts of byte pairs and triples of its lower-cased letters, square-rooted and scaled to length 1.

Training reads labelled rows whose crc32(doc_id as text) mod ``FOLDS`` is not 0, at most ``SAMPLE_ROWS`` of them (the
smallest by hash of doc_id, the same share for each language). The rest is never read for learning.
Families are the fixed groups below; a language outside them is a family of its own.

Defined cases: a null text or one without letters is ``und`` with score 0; with no labelled rows every row is ``und``; a single learned language is
predicted with score 1 for every text with letters; repeated rows are judged alike.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from itertools import combinations

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from graphsum.llm.pieces import bounded
from graphsum.sources.shared import Shared, release_memory

FOLDS = 5
SAMPLE_ROWS = 3_000
SPACE = 1 << 31
DIMENSIONS = 4_096
GROUP_CHARS = 2_000_000
#: Language families by ISO 639-1 code.
FAMILIES = {
    "germanic": ("en", "de", "nl", "sv", "da", "no", "is", "af"),
    "romance": ("fr", "es", "it", "pt", "ro", "ca", "gl"),
    "slavic": ("ru", "uk", "pl", "cs", "sk", "bg", "sr", "hr", "sl"),
}
FAMILY_OF = {lang: family for family, langs in FAMILIES.items() for lang in langs}
_LETTER = re.compile(r"[^\W\d_]").search
_OTHER = re.compile(r"[\W\d_]+").sub


def held_out(doc_id: Column) -> Column:
    return F.pmod(F.crc32(doc_id.cast("string").cast("binary")), F.lit(FOLDS)) == 0


def features(text: str | None, dim: int = DIMENSIONS) -> np.ndarray | None:
    """None for a text without letters."""
    if not text or not _LETTER(text):
        return None
    b = np.frombuffer((" " + _OTHER(" ", text.lower()) + " ").encode("utf-8", "surrogatepass"), np.uint8).astype(np.uint32)
    pairs = b[:-1] * np.uint32(257) + b[1:]
    triples = pairs[:-1] * np.uint32(2654435761) + b[2:] * np.uint32(40503)
    x = np.bincount((pairs * np.uint32(2246822519)) >> np.uint32(20), minlength=4096)[:4096].astype(np.float64)
    x += np.bincount(triples >> np.uint32(20), minlength=4096)[:4096]
    if dim != 4096:
        x = x.reshape(-1, dim).sum(0) if dim < 4096 else np.pad(x, (0, dim - 4096))
    x = np.sqrt(x)
    return x / np.linalg.norm(x)


def svm(x: np.ndarray, y: np.ndarray, c: float = 4.0, passes: int = 12, seed: int = 5) -> np.ndarray:
    """Weights (with a bias as last entry) of a linear SVM, by dual coordinate descent; ``y`` is +1 or -1."""
    rng = np.random.default_rng(seed)
    x = np.hstack([x, np.ones((len(x), 1))])
    w, a, q = np.zeros(x.shape[1]), np.zeros(len(x)), (x * x).sum(1)
    for _ in range(passes):
        for i in rng.permutation(len(x)):
            new = min(max(a[i] - (y[i] * (x[i] @ w) - 1) / q[i], 0.0), c)
            if new != a[i]:
                w += (new - a[i]) * y[i] * x[i]
                a[i] = new
    return w


class Hierarchy:
    """Family weights, then pairwise weights inside each family."""

    def __init__(self, x: np.ndarray, langs: list[str]):
        self.langs = sorted(set(langs))
        lang = np.array(langs)
        family = np.array([FAMILY_OF.get(v, v) for v in langs])
        self.families = sorted(set(family))
        self.members = {f: sorted(set(lang[family == f])) for f in self.families}
        self.family_w = np.array([svm(x, np.where(family == f, 1.0, -1.0)) for f in self.families]) if len(self.families) > 1 else None
        self.pair_w = {}
        for f in self.families:
            for a, b in combinations(self.members[f], 2):
                mine = (lang == a) | (lang == b)
                self.pair_w[a, b] = svm(x[mine], np.where(lang[mine] == a, 1.0, -1.0))

    def predict(self, x: np.ndarray) -> tuple[list[str], np.ndarray]:
        x = np.hstack([x, np.ones((len(x), 1))])
        fam = np.zeros(len(x), int)
        sure = np.ones(len(x))
        if self.family_w is not None:
            m = x @ self.family_w.T
            fam = m.argmax(1)
            sure = 1 / (1 + np.exp(-2 * m.max(1)))
        out = np.empty(len(x), object)
        for k, f in enumerate(self.families):
            rows = np.flatnonzero(fam == k)
            names = self.members[f]
            if not len(rows):
                continue
            votes = np.zeros((len(rows), len(names)))
            for i, j in combinations(range(len(names)), 2):
                d = x[rows] @ self.pair_w[names[i], names[j]]
                p = 1 / (1 + np.exp(-2 * d))
                votes[:, i] += (d >= 0) + 1e-6 * p
                votes[:, j] += (d < 0) + 1e-6 * (1 - p)
                if len(names) == 2:
                    sure[rows] *= np.maximum(p, 1 - p)
            best = votes.argmax(1)
            if len(names) > 2:
                sure[rows] *= votes[np.arange(len(rows)), best] / (len(names) - 1 + 1e-6 * (len(names) - 1))
            out[rows] = np.array(names, object)[best]
        return out.tolist(), np.clip(sure, 0.0, 1.0)


def _described(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(text, lang, h) to (lang, features, h), so that the driver gets rows of one size however long the texts are."""
    for batch in batches:
        made = [(v, x.astype(np.float32).tobytes(), h) for t, v, h in zip(*(c.to_pylist() for c in batch.columns), strict=True) if (x := features(t)) is not None]
        kinds = (pa.string(), pa.binary(), pa.int64())
        yield pa.RecordBatch.from_arrays([pa.array([row[i] for row in made], kind) for i, kind in enumerate(kinds)], ["lang", "x", "h"])


def fit(docs: DataFrame, sample_rows: int = SAMPLE_ROWS) -> Hierarchy | None:
    """``docs`` has doc_id, text, lang."""
    rows = docs.select("doc_id", "text", "lang").where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~F.coalesce(held_out(F.col("doc_id")), F.lit(False)))
    counts = {r["lang"]: r["count"] for r in rows.groupBy("lang").count().collect()}
    if not counts:
        return None
    share = max(1, sample_rows // len(counts))
    limits = [(lang, int(SPACE * min(1.0, (1.2 * share + 100) / n))) for lang, n in sorted(counts.items())]
    limit = rows.sparkSession.createDataFrame(limits, "lang string, limit long")
    hashed = rows.withColumn("h", F.pmod(F.xxhash64("doc_id"), F.lit(SPACE))).join(F.broadcast(limit), "lang").where("h < limit")
    by_lang: dict[str, list] = {}
    for r in hashed.select("text", "lang", "h").mapInArrow(_described, "lang string, x binary, h long").collect():
        by_lang.setdefault(r["lang"], []).append((r["h"], bytes(r["x"])))
    parts = [{"lang": lang, "x": x} for lang, found in by_lang.items() for _, x in sorted(found)[:share]]
    parts.sort(key=lambda r: (r["lang"], r["x"]))
    return Hierarchy(np.array([np.frombuffer(r["x"], np.float32) for r in parts], np.float64), [r["lang"] for r in parts]) if parts else None


def _judge(shared):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        model = shared.value
        for batch in batches:
            for part in bounded(batch, GROUP_CHARS):
                made = [features(t) if model else None for t in part.column(1).to_pylist()]
                pred, score = ["und"] * len(made), [0.0] * len(made)
                rows = [i for i, x in enumerate(made) if x is not None]
                if rows:
                    for i, p, s in zip(rows, *model.predict(np.array([made[i] for i in rows])), strict=True):
                        pred[i], score[i] = p, float(s)
                yield pa.RecordBatch.from_arrays([part.column(0), pa.array(pred, pa.string()), pa.array(score, pa.float64())], ["doc_id", "lang_pred", "score"])
        release_memory()

    return run


def identify(docs: DataFrame, model: Hierarchy | None) -> DataFrame:
    """Per row of ``docs``: ``doc_id, held_out, lang_pred, score``."""
    rows = docs.select(F.col("doc_id").cast("long"), "text")
    shared = Shared(docs.sparkSession, model)
    out = rows.mapInArrow(_judge(shared), "doc_id long, lang_pred string, score double")
    return out.select("doc_id", F.coalesce(held_out(F.col("doc_id")), F.lit(False)).alias("held_out"), "lang_pred", "score")
