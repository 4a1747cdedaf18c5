"""Quality classifier by attention-based multiple-instance learning.

A document is a bag of passages of ``PASSAGE`` words.  Each passage is encoded
from measures of its form and from its wording, as random projections of its words; gated attention weights, learned from
document labels alone, pool the encodings, and the pooled one is scored.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as tx
from .lm import remainder

PASSAGE = 50
#: Labelled rows that the classifier is fitted on at most, and bytes of a text that it learns from; longer ones are only scored.
TRAIN_ROWS, TRAIN_BYTES = 6_000, 1 << 17
HIDDEN, GATE, STEPS, RATE, DECAY = 16, 8, 400, 0.02, 1e-4
THRESHOLD = 0.3

_KINDS = ["upper", "lower", "digit", "high", "stop", "comma", "shout", "bar", "mark", "other"]
KIND = np.full(256, 9, np.uint8)
for _b in range(256):
    _c = chr(_b)
    if _b >= 128:
        KIND[_b] = 3
    elif _c.isupper():
        KIND[_b] = 0
    elif _c.islower():
        KIND[_b] = 1
    elif _c.isdigit():
        KIND[_b] = 2
    elif _c == ".":
        KIND[_b] = 4
    elif _c in ",;:'\"-()":
        KIND[_b] = 5
    elif _c in "!?":
        KIND[_b] = 6
    elif _c in "|<>{}[]\\/=_":
        KIND[_b] = 7
    elif _c in "#$%&*@^~+":
        KIND[_b] = 8
FEATURES = [*_KINDS, "word_length", "long_words", "short_words", "bare_marks", "seen_words", "seen_runs", "line_ends", "size"]
#: Fixed random directions that the words of a passage are projected on, by their hashes.
WORDING = 8
FEATURES += [f"wording_{_k}" for _k in range(WORDING)]


def passages(w: tx.Words) -> tuple[np.ndarray, np.ndarray]:
    """Measures of all passages of the texts of a chunk, and where each text's begin; an empty text is one empty passage."""
    n = w.counts()
    bags = np.maximum(1, -(-n // PASSAGE))
    of = np.concatenate([[0], np.cumsum(bags)])
    x = np.zeros((int(of[-1]), len(FEATURES)))
    if len(w.starts):
        full = np.flatnonzero(n)
        firsts = np.concatenate([np.arange(w.of[d], w.of[d + 1], PASSAGE) for d in full])
        row = np.concatenate([np.arange(of[d], of[d + 1]) for d in full])
        size = w.ends - w.starts
        words = np.add.reduceat(np.ones(len(size)), firsts)
        letters = np.add.reduceat(size.astype(float), firsts)
        solid = np.zeros(len(w.data) + 1, np.int64)
        kinds = KIND[w.data]
        for k in range(len(_KINDS)):
            np.cumsum((kinds == k) & ~tx.SPACE[w.data], out=solid[1:])
            per_word = (solid[w.ends] - solid[w.starts]).astype(float)
            x[row, k] = np.add.reduceat(per_word, firsts) / letters
        h = w.hashes()
        x[row, 10] = letters / words / 10
        x[row, 11] = np.add.reduceat((size > 14).astype(float), firsts) / words
        x[row, 12] = np.add.reduceat((size <= 3).astype(float), firsts) / words
        bare = (size == 1) & (kinds[w.starts] >= 4)
        x[row, 13] = np.add.reduceat(bare.astype(float), firsts) / words
        x[row, 14] = np.add.reduceat(_seen(h, w.text_of_word()).astype(float), firsts) / words
        run = np.zeros(len(h), bool)
        g = tx.grams(h, 4)
        if len(g):
            run[: len(g)] = _seen(g, w.text_of_word()[: len(g)]) & tx.whole(w.of, len(g), 4)
        x[row, 15] = np.add.reduceat(run.astype(float), firsts) / words
        lines = np.zeros(len(w.data) + 1, np.int64)
        np.cumsum(w.data == 10, out=lines[1:])
        last = np.append(firsts[1:], len(size)) - 1
        x[row, 16] = (lines[w.ends[last]] - lines[w.starts[firsts]]) / words
        x[row, 17] = words / PASSAGE
        bits = tx.mix(tx.words(w.data, w.bounds, 0, len(w.bounds) - 1, tx.LOWER).hashes())
        for k in range(WORDING):
            sign = (bits >> np.uint64(k) & np.uint64(1)).astype(float) * 2 - 1
            x[row, 18 + k] = np.add.reduceat(sign, firsts) / np.sqrt(words)
    return x, of


def _seen(h: np.ndarray, text: np.ndarray) -> np.ndarray:
    """Which hashes have occurred before in their text."""
    code = tx.mix(h ^ tx.mix(text.astype(np.uint64)))
    order = np.argsort(code, kind="stable")
    again = np.zeros(len(h), bool)
    again[order[1:]] = code[order[1:]] == code[order[:-1]]
    return again


@dataclass
class Pooling:
    """Encoder, gated attention and scorer; ``mean`` and ``scale`` standardise the measures."""

    mean: np.ndarray
    scale: np.ndarray
    p: dict[str, np.ndarray]

    def forward(self, x: np.ndarray, of: np.ndarray) -> tuple:
        p, at = self.p, of[:-1]
        n = np.diff(of)
        z = (x - self.mean) / self.scale
        h = np.tanh(z @ p["w"] + p["b"])
        t = np.tanh(h @ p["v"])
        s = 1 / (1 + np.exp(-(h @ p["u"])))
        e = (t * s) @ p["a"]
        e = np.exp(e - np.repeat(np.maximum.reduceat(e, at), n))
        weight = e / np.repeat(np.add.reduceat(e, at), n)
        pooled = np.add.reduceat(weight[:, None] * h, at)
        return z, h, t, s, weight, pooled, 1 / (1 + np.exp(-np.clip(pooled @ p["c"] + p["d"], -40, 40)))

    def score(self, x: np.ndarray, of: np.ndarray) -> np.ndarray:
        return self.forward(x, of)[-1]

    def gradient(self, x: np.ndarray, of: np.ndarray, y: np.ndarray) -> dict[str, np.ndarray]:
        p, at, n = self.p, of[:-1], np.diff(of)
        z, h, t, s, weight, pooled, score = self.forward(x, of)
        out = (score - y) / len(y)
        d_pooled = np.repeat(out[:, None] * p["c"], n, 0)
        d_weight = (d_pooled * h).sum(1)
        d_e = weight * (d_weight - np.repeat(np.add.reduceat(weight * d_weight, at), n))
        d_t, d_s = d_e[:, None] * p["a"] * s * (1 - t * t), d_e[:, None] * p["a"] * t * s * (1 - s)
        d_h = (weight[:, None] * d_pooled + d_t @ p["v"].T + d_s @ p["u"].T) * (1 - h * h)
        return {"w": z.T @ d_h, "b": d_h.sum(0), "v": h.T @ d_t, "u": h.T @ d_s, "a": (t * s).T @ d_e, "c": pooled.T @ out, "d": out.sum(keepdims=True)}


def fit(x: np.ndarray, of: np.ndarray, y: np.ndarray, seed: int = 3) -> Pooling:
    """Full-batch Adam on the log loss, from a fixed start."""
    rng = np.random.default_rng(seed)
    k = x.shape[1]
    p = {"w": rng.normal(0, k**-0.5, (k, HIDDEN)), "b": np.zeros(HIDDEN), "v": rng.normal(0, 0.3, (HIDDEN, GATE)), "u": rng.normal(0, 0.3, (HIDDEN, GATE)), "a": rng.normal(0, 0.3, GATE), "c": np.zeros(HIDDEN), "d": np.zeros(1)}
    model = Pooling(x.mean(0) if len(x) else np.zeros(k), (x.std(0) if len(x) else np.zeros(k)) + 1e-3, p)
    if not len(y):
        return model
    first, second = ({n: np.zeros_like(v) for n, v in p.items()} for _ in range(2))
    for step in range(1, STEPS + 1):
        for n, g in model.gradient(x, of, y).items():
            g = g + DECAY * p[n]
            first[n] = 0.9 * first[n] + 0.1 * g
            second[n] = 0.999 * second[n] + 0.001 * g * g
            p[n] -= RATE * (first[n] / (1 - 0.9**step)) / (np.sqrt(second[n] / (1 - 0.999**step)) + 1e-8)
    return model


MEASURED = "label int, x array<double>"


def _measure(batches):
    for b in batches:
        labels = b.column(1)
        for w in tx.each_chunk(b.column(0)):
            x, of = passages(w)
            at = pa.array((of * x.shape[1]).astype(np.int32))
            yield pa.RecordBatch.from_arrays([labels.slice(w.first, w.last - w.first), pa.ListArray.from_arrays(at, pa.array(x.ravel()))], names=["label", "x"])


def train(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", folds: int = 5, rows: int = TRAIN_ROWS) -> Pooling:
    """Fits on at most ``rows`` labelled documents of at most ``TRAIN_BYTES`` whose crc32(id) modulo ``folds`` is not 0, in a fixed pseudo-random order."""
    y = labels.filter(F.col(label_col).isin(0, 1) & (remainder(id_col, folds) != 0)).groupBy(F.col(id_col).cast("long").alias("i")).agg(F.max(label_col).cast("int").alias("label"))
    chosen = y.orderBy(F.xxhash64("i")).limit(rows)
    met = docs.select(F.col(id_col).cast("long").alias("i"), F.col(text_col).alias("body")).filter(F.coalesce(F.octet_length("body"), F.lit(0)) <= TRAIN_BYTES).join(F.broadcast(chosen), "i")
    got = met.select("body", "label").mapInArrow(_measure, MEASURED).toArrow()
    lists = got.column("x").combine_chunks()
    if isinstance(lists, pa.ChunkedArray):
        lists = pa.concat_arrays(lists.chunks) if lists.num_chunks else pa.array([], pa.list_(pa.float64()))
    x = lists.flatten().to_numpy(zero_copy_only=False).reshape(-1, len(FEATURES))
    n = np.array([len(v) for v in lists], np.int64) // len(FEATURES)
    y = got.column("label").to_numpy()
    bags = np.concatenate([[0], np.cumsum(n)])
    order = np.lexsort((*(x[bags[:-1], k] for k in range(4)), n, y)) if len(y) else np.zeros(0, np.int64)
    # A fixed order of the bags, as that of collected rows may differ from run to run.
    x = np.concatenate([x[:0], *(x[bags[i] : bags[i + 1]] for i in order)])
    return fit(x, np.concatenate([[0], np.cumsum(n[order])]), y[order].astype(float))


SCORES = "doc_id long, score double, n_passages long"


def _score(shared):
    def run(batches):
        model = shared.value
        for b in batches:
            for w in tx.each_chunk(b.column(1)):
                x, of = passages(w)
                yield pa.RecordBatch.from_arrays([b.column(0).slice(w.first, w.last - w.first), pa.array(model.score(x, of)), pa.array(np.diff(of).astype(np.int64))], names=["doc_id", "score", "n_passages"])

    return run


def classify(docs: DataFrame, labels: DataFrame, id_col: str = "doc_id", text_col: str = "text", label_col: str = "quality", folds: int = 5) -> DataFrame:
    """``(doc_id, held_out, score, predicted, n_passages)``, a row for each row of ``docs``.

    Learns only from labels of rows whose crc32(id) modulo ``folds`` is not 0;
    labels other than 0 and 1 are passed over, of repeated ones the largest
    counts.  Without any label every score is one half.  A null or blank text is
    one empty passage.  A null id is not held out.  Repeated rows give equal
    rows; other columns are not read; an empty table gives an empty result.
    """
    model = train(docs, labels, id_col, text_col, label_col, folds)
    shared = docs.sparkSession.sparkContext.broadcast(model)
    out = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("body")).mapInArrow(_score(shared), SCORES)
    held = F.coalesce(remainder("doc_id", folds) == 0, F.lit(False))
    return out.select(F.col("doc_id").alias(id_col), held.alias("held_out"), "score", (F.col("score") >= THRESHOLD).cast("int").alias("predicted"), "n_passages")
