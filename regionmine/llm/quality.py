"""Quality classifier: random-indexing word vectors, pooled per document, and a two-layer network
in numpy with temperature-calibrated probabilities.

A word gives two features: its letters in lower case and its shape (case, digits, the symbols that
hang on it); a pair of equal neighbours and the share of distinct words give features as well.
Features are hashed to a fixed number of rows. Every row has a sparse random index vector; the
context vector of a row is the sum of the index vectors of features near it in the training texts.
Index plus scaled context vector is the feature's vector. A document pools the vectors of letters
and of shapes by their means. The network is trained on part of the sample and its logits are
divided by the temperature that fits the other part best.

The model is fitted on a bounded sample of labelled rows (``SAMPLE``, smallest hashes of doc_id
first, training fold only); every document is scored, on its whole text.
"""

from __future__ import annotations

import re
import zlib
from collections import Counter
from dataclasses import dataclass

import numpy as np
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common

SAMPLE = 6000
ROWS, DIM, NONZERO, WINDOW, HIDDEN = 1 << 14, 64, 6, 2, 32
CUT = 0.3
FOLDS = 5
LETTERS = re.compile(r"[^\W\d_]+")


def held_out(doc_id: Column) -> Column:
    """Rows that labels are never learned from: crc32 of doc_id as text, modulo 5, is 0."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % FOLDS == 0, F.lit(False))


def _row(name: str) -> int:
    return zlib.crc32(name.encode("utf-8", "surrogatepass")) % ROWS


def _word(word: str) -> tuple[int, int]:
    """Rows of a word's letters and of its shape."""
    core = "".join(LETTERS.findall(word))
    case = "U" if core.isupper() and len(core) > 1 else "T" if core[:1].isupper() else "l" if core else "-"
    tail = "".join(sorted({c for c in word if not c.isalnum()}))[:8]
    digits = "d" if any(map(str.isdigit, word)) else ""
    return _row(core.lower()), _row(f"\x00{case}{digits}{tail}{'long' if len(word) > 24 else ''}")


class Vectors:
    """Feature vectors; index vectors follow from the row number alone."""

    def __init__(self, context: np.ndarray | None = None) -> None:
        rng = np.random.default_rng(17)
        self.index = np.zeros((ROWS, DIM), np.float32)
        where = rng.integers(0, DIM, (ROWS, NONZERO))
        np.add.at(self.index, (np.arange(ROWS)[:, None], where), rng.choice(np.array([-1, 1], np.float32), (ROWS, NONZERO)))
        self.table = self.index
        self.known: dict[str, tuple[int, int]] = {}
        if context is not None:
            self.table = self.index + 2 * context / np.maximum(np.linalg.norm(context, axis=1, keepdims=True), 1e-6)

    def rows(self, words: list[str]) -> list[tuple[int, int]]:
        known = self.known
        if len(known) > 200_000:
            known.clear()
        return [known.get(w) or known.setdefault(w, _word(w)) for w in words]

    def learn(self, texts: list[str]) -> np.ndarray:
        """Context vectors of all rows from whole texts."""
        context = np.zeros((ROWS, DIM), np.float32)
        for text in texts:
            if not (words := text.split()):
                continue
            own, shape = np.array(self.rows(words)).T
            sums = np.zeros((len(own), DIM), np.float32)
            both = self.index[own] + self.index[shape]
            for step in range(1, WINDOW + 1):
                sums[step:] += both[:-step]
                sums[:-step] += both[step:]
            for of in (own, shape):
                distinct, at = np.unique(of, return_inverse=True)
                order = np.argsort(at, kind="stable")
                starts = np.searchsorted(at[order], np.arange(len(distinct)))
                context[distinct] += np.add.reduceat(sums[order], starts, axis=0)
        return context

    def pool(self, text: str) -> np.ndarray:
        """Means of letter vectors and of shape vectors, and of what the whole text shows."""
        words = text.split()
        out = np.zeros(3 * DIM, np.float32)
        if not words:
            return out
        times = Counter(words)
        rows = np.array(self.rows(list(times)))
        share = np.fromiter(times.values(), np.float32, len(times)) / len(words)
        out[:DIM] = share @ self.table[rows[:, 0]]
        out[DIM : 2 * DIM] = share @ self.table[rows[:, 1]]
        stutter = sum(map(str.__eq__, words, words[1:])) / len(words)
        marks = (f"\x01stutter{min(5, int(stutter * 10))}", f"\x01size{len(words).bit_length()}", f"\x01distinct{int(10 * len(times) / len(words)) if len(words) > 30 else 'short'}")
        out[2 * DIM :] = sum(self.index[_row(m)] for m in marks)
        return out


@dataclass
class Model:
    context: np.ndarray
    w1: np.ndarray
    b1: np.ndarray
    w2: np.ndarray
    b2: float
    mean: np.ndarray
    scale: np.ndarray
    temperature: float

    def logits(self, x: np.ndarray) -> np.ndarray:
        return np.maximum((x - self.mean) / self.scale @ self.w1 + self.b1, 0) @ self.w2 + self.b2

    def scores(self, x: np.ndarray) -> np.ndarray:
        return _sigmoid(self.logits(x) / self.temperature)


def _sigmoid(z: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(z, -30, 30)))


def train(texts: list[str], labels: list[int], epochs: int = 60, batch: int = 128, rate: float = 2e-3, decay: float = 1e-4) -> Model:
    """Two layers by Adam on the logistic loss; every fifth row is kept for the temperature."""
    context = Vectors().learn(texts)
    vectors = Vectors(context)
    x = np.stack([vectors.pool(t) for t in texts]) if texts else np.zeros((0, 3 * DIM), np.float32)
    y = np.array(labels, np.float64)
    rng = np.random.default_rng(29)
    w = [rng.normal(0, (2 / x.shape[1]) ** 0.5, (x.shape[1], HIDDEN)), np.zeros(HIDDEN), rng.normal(0, (2 / HIDDEN) ** 0.5, HIDDEN), np.zeros(1)]
    model = Model(context, w[0], w[1], w[2], 0.0, np.zeros(x.shape[1]), np.ones(x.shape[1]), 1.0)
    if not len(y):
        model.w2 = np.zeros(HIDDEN)
        return model
    model.mean, model.scale = x.mean(0), np.maximum(x.std(0), 1e-3)
    fitted = np.arange(len(y)) % 5 != 4 if len(y) >= 50 else np.ones(len(y), bool)
    z, t = (x - model.mean) / model.scale, y
    zf, tf = z[fitted], t[fitted]
    first, second, step = [np.zeros_like(p) for p in w], [np.zeros_like(p) for p in w], 0
    for _ in range(epochs):
        order = rng.permutation(len(tf))
        for at in range(0, len(order), batch):
            xb, yb = zf[order[at : at + batch]], tf[order[at : at + batch]]
            hidden = np.maximum(xb @ w[0] + w[1], 0)
            error = (_sigmoid(hidden @ w[2] + w[3]) - yb) / len(yb)
            back = np.outer(error, w[2]) * (hidden > 0)
            grads = [xb.T @ back + decay * w[0], back.sum(0), hidden.T @ error + decay * w[2], np.array([error.sum()])]
            step += 1
            for p, g, m, v in zip(w, grads, first, second):
                m += 0.1 * (g - m)
                v += 0.001 * (g * g - v)
                p -= rate * (m / (1 - 0.9**step)) / (np.sqrt(v / (1 - 0.999**step)) + 1e-8)
    model.w1, model.b1, model.w2, model.b2 = w[0], w[1], w[2], float(w[3][0])
    kept = ~fitted if (~fitted).any() else fitted
    logits, target = model.logits(x[kept]), y[kept]
    loss = lambda k: -np.mean(np.log(np.where(target == 1, p := _sigmoid(logits / k), 1 - p) + 1e-12))
    model.temperature = float(min(np.geomspace(0.25, 8, 61), key=loss))
    return model


def fit(docs: DataFrame, labels: DataFrame, sample: int = SAMPLE) -> Model:
    """The model from at most ``sample`` labelled rows of the training fold. Null labels and texts
    and rows without a document are left out; of a doc_id's labels the largest holds, of its texts the
    one with the smallest hash."""
    known = labels.where(F.col("quality").isNotNull() & F.col("doc_id").isNotNull()).groupBy(F.col("doc_id").cast("long").alias("label_id")).agg(F.max("quality").cast("int").alias("quality"))
    chosen = known.where(~held_out(F.col("label_id"))).orderBy(F.xxhash64("label_id"), "label_id").limit(sample)
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").where(F.col("text").isNotNull()).join(F.broadcast(chosen), F.col("doc_id") == F.col("label_id"))
    # one text a label, however many rows repeat a doc_id
    one = rows.groupBy("label_id").agg(F.min_by("text", F.struct(F.xxhash64("text"), "text")).alias("text"), F.first("quality").alias("quality"))
    got = sorted((r["label_id"], r["text"], r["quality"]) for r in one.collect())  # at most ``sample`` rows
    return train([r[1] for r in got], [r[2] for r in got])


def calibration_error(scores, labels, bins: int = 10) -> float:
    """Mean distance between the scores of a bin and its share of label 1, weighed by rows."""
    scores, labels = np.asarray(scores, np.float64), np.asarray(labels, np.float64)
    at = np.minimum((scores * bins).astype(int), bins - 1)
    return float(sum(abs((scores[at == b] - labels[at == b]).sum()) for b in range(bins)) / max(1, len(scores)))


def score(docs: DataFrame, model: Model, cut: float = CUT) -> DataFrame:
    """doc_id, held_out, score, predicted for every row, null and empty texts too; the score sees
    the text only."""
    shared = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        m = shared.value
        vectors = Vectors(m.context)

        def work(rows):
            x = np.stack([vectors.pool(t) for t in rows["text"]]) if rows["text"] else np.zeros((0, 3 * DIM))
            return {"doc_id": rows["doc_id"], "score": m.scores(x).tolist()}

        return work

    scored = common.arrow_map(common.text_of(docs), make, "doc_id long, score double")
    return scored.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "score", (F.col("score") >= cut).cast("int").alias("predicted"))


def keep_good(docs: DataFrame, model: Model, cut: float = CUT) -> DataFrame:
    """The documents that the classifier does not reject; all their columns."""
    shared = docs.sparkSession.sparkContext.broadcast(model)
    names = docs.columns

    def run(batches):
        import pyarrow as pa
        import pyarrow.compute as pc

        common.begin()
        common.let_go()
        m = shared.value
        vectors = Vectors(m.context)
        for batch in batches:
            for part in common.portions(batch):
                texts = pc.fill_null(part.column(names.index("text")), "").to_pylist()
                good = m.scores(np.stack([vectors.pool(t) for t in texts])) >= cut if texts else []
                yield part.filter(pa.array(good, pa.bool_()))

    return docs.mapInArrow(run, docs.schema)
