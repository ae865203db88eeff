"""Document quality by positive-unlabelled learning.

Trusted positives are rows labelled 1; unlabelled web text is any training text. A linear
scorer is fitted by the non-negative unbiased risk

    prior * E_pos[loss(f)] + max(0, E_unl[loss(-f)] - prior * E_pos[loss(-f)])

with the logistic loss. The class prior is estimated from the training fold: the share of
1 among its labelled rows, or, where no row is labelled 0, the ratio of mean scores of a
plain labelled-against-unlabelled fit.

Features describe form, not content: relative frequencies of adjacent character classes
(lower and upper letters, digits, blanks, line breaks and each punctuation mark) and
measures of word length and repetition. Nothing is taken from lang, source or doc_id.

Null and empty texts have all-zero features and get the score of these. Repeated rows are
scored one by one. Without any positive label the score is the prior 0.5 for every row.
Extra columns may have any names; labels that repeat a doc_id count as often in the prior
and once in the sample.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repnn.llm.common import crc_fold, in_slices

MARKS = "!\"#$%&'()*+,-./:;<=>?@[\\]^_`{|}~"
CLASSES = 6 + len(MARKS)
EXTRA = 10
WIDTH = CLASSES * CLASSES + EXTRA


def _class_table() -> bytes:
    """Class of each UTF-8 byte: 0 other controls, 1 blank, 2 line break, 3 lower (and all
    non-ASCII), 4 upper, 5 digit, then one for each mark."""
    table = bytearray(256)
    table[9] = table[32] = 1
    table[10] = table[13] = 2
    for b in range(256):
        c = chr(b)
        if b >= 128 or "a" <= c <= "z":
            table[b] = 3
        elif "A" <= c <= "Z":
            table[b] = 4
        elif "0" <= c <= "9":
            table[b] = 5
        elif c in MARKS:
            table[b] = 6 + MARKS.index(c)
    return bytes(table)


TABLE = _class_table()


def features(text: str | None) -> np.ndarray:
    out = np.zeros(WIDTH, np.float32)
    data = (text or "").encode("utf-8", "surrogatepass")
    if not data:
        return out
    code = np.frombuffer(data.translate(TABLE), np.uint8)
    pairs = np.bincount(code[:-1].astype(np.int32) * CLASSES + code[1:], minlength=CLASSES * CLASSES)
    out[: CLASSES * CLASSES] = np.sqrt(pairs / max(code.size - 1, 1))
    words = data.lower().split()
    n = max(len(words), 1)
    lines = data.split(b"\n")
    sizes = np.fromiter(map(len, words), np.float32, len(words)) if words else np.zeros(1, np.float32)
    distinct = len(set(words))
    again = sum(map(bytes.__eq__, words, words[1:]))
    out[CLASSES * CLASSES :] = (
        np.log1p(n) / 10,
        sizes.mean() / 10,
        sizes.std() / 10,
        distinct / n,
        np.log1p(distinct) / np.log1p(n),
        again / n,
        np.sqrt(again / n),
        len(set(lines)) / len(lines),
        len(lines) / n,
        np.log1p(sizes.max()) / 10,
    )
    return out


@dataclass(frozen=True)
class QualityModel:
    weights: np.ndarray
    shift: float
    mean: np.ndarray
    scale: np.ndarray
    prior: float

    def scores(self, x: np.ndarray) -> np.ndarray:
        f = np.clip((x - self.mean) / self.scale, -8, 8) @ self.weights + self.shift
        return 1 / (1 + np.exp(-np.clip(f, -30, 30)))


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return 1 / (1 + np.exp(-np.clip(x, -30, 30)))


def _descend(x: np.ndarray, slope, rounds: int, rate: float, decay: float) -> tuple[np.ndarray, float]:
    """Adam over the weights of a linear scorer; ``slope`` gives d risk / d f for each row."""
    w = np.zeros(x.shape[1] + 1)
    m, v = np.zeros_like(w), np.zeros_like(w)
    for t in range(1, rounds + 1):
        g = slope(x @ w[:-1] + w[-1])
        grad = np.r_[g @ x + decay * w[:-1], g.sum()]
        m = 0.9 * m + 0.1 * grad
        v = 0.999 * v + 0.001 * grad * grad
        w -= rate * (m / (1 - 0.9**t)) / (np.sqrt(v / (1 - 0.999**t)) + 1e-8)
    return w[:-1], float(w[-1])


def fit_nonnegative(pos: np.ndarray, unl: np.ndarray, prior: float, rounds: int = 400, rate: float = 0.02, decay: float = 1e-4) -> tuple[np.ndarray, float]:
    """Minimise the non-negative risk. Where the estimated negative part falls below zero,
    the step undoes it (the gradient of its negation), as the estimator prescribes."""
    n_pos, n_unl = len(pos), len(unl)

    def slope(f: np.ndarray) -> np.ndarray:
        fp, fu = f[:n_pos], f[n_pos:]
        negative = np.logaddexp(0, fu).mean() - prior * np.logaddexp(0, fp).mean()
        up, un = -_sigmoid(-fp) * prior / n_pos, _sigmoid(fu) / n_unl
        down = -prior * _sigmoid(fp) / n_pos
        return np.r_[up + down, un] if negative >= 0 else np.r_[-down, -un]

    return _descend(np.vstack([pos, unl]), slope, rounds, rate, decay)


def estimate_prior(pos: np.ndarray, unl: np.ndarray, ones: int, zeros: int) -> float:
    if zeros and ones:
        return ones / (ones + zeros)
    x = np.vstack([pos, unl])
    s = np.r_[np.ones(len(pos)), np.zeros(len(unl))]
    w, b = _descend(x, lambda f: (_sigmoid(f) - s) / len(s), 200, 0.05, 1e-3)
    g = _sigmoid(x @ w + b)
    return float(np.clip(g[len(pos) :].mean() / max(g[: len(pos)].mean(), 1e-9), 0.05, 0.95))


def fit_quality(docs: DataFrame, labels: DataFrame, max_positive: int = 3000, max_unlabelled: int = 6000) -> QualityModel:
    """Fit on a bounded sample of the training fold: rows whose hashed ids sort first, at
    most ``max_positive`` labelled 1 and ``max_unlabelled`` of any kind (the two bounds
    are the documented limit of what reaches the driver)."""
    marks = labels.where((crc_fold(F.col("doc_id")) != 1) & F.col("quality").isNotNull())
    tally = {r["quality"]: r["n"] for r in marks.groupBy("quality").agg(F.count("*").alias("n")).collect()}
    order = [F.xxhash64("doc_id"), F.col("doc_id")]
    pos_ids = marks.where("quality = 1").select("doc_id").orderBy(*order).limit(max_positive).withColumn("__kind", F.lit(1))
    train = docs.where((crc_fold(F.col("doc_id")) != 1) & F.col("doc_id").isNotNull())
    unl_ids = train.select("doc_id").orderBy(F.xxhash64(F.lit(7), "doc_id"), "doc_id").limit(max_unlabelled).withColumn("__kind", F.lit(0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            kind = batch.column(0)
            flat = np.concatenate([np.zeros(0, np.float32), *map(features, in_slices(batch.column(1)))])
            x = pa.ListArray.from_arrays(np.arange(0, flat.size + 1, WIDTH, dtype=np.int32), pa.array(flat))
            yield pa.RecordBatch.from_arrays([kind, x], ["kind", "x"])

    ids = pos_ids.unionByName(unl_ids).distinct()
    rows = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").dropDuplicates(["doc_id", "__kind"]).select("__kind", "text").mapInArrow(run, "kind int, x array<float>").toArrow()
    kind = rows["kind"].to_numpy()
    x = np.concatenate([c.values.to_numpy() for c in rows["x"].chunks] or [np.zeros(0, np.float32)]).reshape(len(kind), WIDTH)
    pos, unl = x[kind == 1].astype(float), x[kind == 0].astype(float)
    if not len(pos) or not len(unl):
        return QualityModel(np.zeros(WIDTH), 0.0, np.zeros(WIDTH), np.ones(WIDTH), 0.5)
    order_in = np.lexsort(unl.T[:40])  # the sum must not depend on the order of arrival
    unl, pos = unl[order_in], pos[np.lexsort(pos.T[:40])]
    mean, scale = unl.mean(axis=0), np.maximum(unl.std(axis=0), 1e-2)
    pos, unl = (np.clip((v - mean) / scale, -8, 8) for v in (pos, unl))
    prior = estimate_prior(pos, unl, tally.get(1, 0), tally.get(0, 0))
    weights, shift = fit_nonnegative(pos, unl, prior)
    return QualityModel(weights, shift, mean, scale, prior)


def score_quality(docs: DataFrame, model: QualityModel) -> DataFrame:
    """doc_id, score (0 to 1) and predicted of every row: one pass, no shuffle."""
    shared = docs.sparkSession.sparkContext.broadcast((model.weights, model.shift, model.mean, model.scale, model.prior))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = QualityModel(*shared.value)
        for batch in batches:
            score = np.zeros(batch.num_rows)
            for at in range(0, batch.num_rows, 256):
                texts = batch.column(1).slice(at, 256).to_pylist()
                score[at : at + 256] = own.scores(np.stack([features(t) for t in texts]))
            yield pa.RecordBatch.from_arrays([batch.column(0), pa.array(score)], ["doc_id", "score"])

    kind = docs.schema["doc_id"].dataType.simpleString()
    scored = docs.select("doc_id", "text").mapInArrow(run, f"doc_id {kind}, score double")
    return scored.withColumn("predicted", (F.col("score") >= 0.5).cast("int"))
