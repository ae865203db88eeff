"""Language identification by mixture inference.

Each language has a smoothed distribution over the letter trigrams of its words. A
document's words are taken as drawn from a mixture of languages; expectation-maximisation
estimates the proportions, and a language joins the document's set only if the
likelihood it adds outweighs a penalty per language (half the logarithm of the number of
words, times ``penalty``). The predicted language has the largest proportion.

``fit`` says how well the mixture explains a text: its log-likelihood less that of a
background in which all trigrams are equally likely. A text in none of the languages falls
below zero by much, while a short one can't fall far.

Null texts and texts without a letter give ``und`` with score 0 and no fit. Repeated rows
are predicted one by one; equal proportions go to the language that sorts first. EM ends
when no proportion moves by 1e-4, or after ``ROUNDS`` rounds. Extra columns may have any
names. The model has languages x bins numbers, and bins shrink so that it never has more
than ``MODEL_NUMBERS``, whatever number of values ``lang`` has.
"""

from __future__ import annotations

import re
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.llm.common import crc_fold, in_slices, quoted, store

WORD = re.compile(r"[^\W\d_]+")
#: distinct words whose likelihoods a worker keeps before it starts afresh
CACHE_WORDS = 200_000
#: rounds of expectation-maximisation at most, and numbers of the model at most
ROUNDS = 25
MODEL_NUMBERS = 1 << 24


@dataclass(frozen=True)
class LanguageModel:
    """Log-probabilities of hashed trigrams: one row per bin, one column per language."""

    languages: tuple[str, ...]
    logp: np.ndarray

    @property
    def bits(self) -> int:
        return int(self.logp.shape[0]).bit_length() - 1


def _letters(text: str | None) -> list[str]:
    return [w for w in WORD.findall((text or "").lower()) if any(map(str.isalpha, w))]


def trigram_bins(words: list[str], bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Bins of all trigrams of bounded words ``^word$``, and how many each word has."""
    coded = [f"^{w}$" for w in words]
    sizes = np.fromiter(map(len, coded), np.int64, len(coded))
    code = np.frombuffer("".join(coded).encode("utf-32-le", "surrogatepass"), np.uint32).astype(np.uint64)
    mixed = (code[:-2] * np.uint64(0x9E3779B97F4A7C15)) ^ (code[1:-1] * np.uint64(0xC2B2AE3D27D4EB4F)) ^ (code[2:] * np.uint64(0x165667B19E3779F9))
    mixed *= np.uint64(0xD6E8FEB86659FD93)
    ends = np.cumsum(sizes)
    inside = np.ones(max(code.size - 2, 0), bool)
    inside[(ends[:-1, None] - [2, 1]).ravel()] = False
    return (mixed[inside] >> np.uint64(64 - bits)).astype(np.int64), sizes - 2


def training_rows(docs: DataFrame, per_language: int) -> DataFrame:
    """At most ``per_language`` labelled training rows of each language: those whose hashed
    ids sort first. The documented bound of the fit; all else here covers every row."""
    ids = docs.where((crc_fold(F.col("doc_id")) != 1) & F.col("lang").isNotNull() & F.col("text").isNotNull()).select("doc_id", "lang")
    sizes = ids.groupBy("lang").agg(F.count("*").alias("n"))
    # a cut on the hash, different for each language, leaves about three times the bound,
    # so that ranking never gathers a frequent language (sizes: a row per language)
    low = ids.join(F.broadcast(sizes), "lang").where(F.pmod(F.xxhash64("doc_id"), F.col("n")) < 3 * per_language + 100)
    order = W.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id")
    chosen = low.withColumn("__n", F.row_number().over(order)).where(F.col("__n") <= per_language)
    # at most per_language rows for each language, fewer than the model has numbers: broadcast
    return docs.select("doc_id", "lang", "text").join(F.broadcast(chosen.select("doc_id", "lang").distinct()), ["doc_id", "lang"])


def fit_language_model(docs: DataFrame, per_language: int = 1500, bits: int = 15, smooth: float = 0.5) -> LanguageModel:
    """Trigram counts are summed where the rows are; only languages x 2**bits sums reach
    the driver, whatever the size of ``docs``."""

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            for lang, text in zip(*map(in_slices, batch.columns), strict=True):
                if (words := _letters(text)):
                    sums.setdefault(lang, np.zeros(1 << bits, np.int64))
                    sums[lang] += np.bincount(trigram_bins(words, bits)[0], minlength=1 << bits)
        for lang, v in sums.items():
            at = np.flatnonzero(v)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * at.size, pa.string()), pa.array(at), pa.array(v[at])], ["lang", "bin", "cnt"])

    rows = store(training_rows(docs, per_language).select("lang", "text"), "training-texts")
    languages = max(rows.agg(F.count_distinct("lang")).first()[0], 1)
    bits = max(1, min(bits, (MODEL_NUMBERS // languages).bit_length() - 1))
    parts = rows.mapInArrow(count, "lang string, bin bigint, cnt bigint")
    table = parts.groupBy("lang", "bin").agg(F.sum("cnt").alias("cnt")).toArrow()
    names = sorted(set(table["lang"].to_pylist()))
    if not names:
        return LanguageModel((), np.zeros((1 << bits, 0)))
    counts = np.full((1 << bits, len(names)), smooth)
    at = {name: i for i, name in enumerate(names)}
    column = np.array([at[x] for x in table["lang"].to_pylist()])
    np.add.at(counts, (table["bin"].to_numpy(), column), table["cnt"].to_numpy())
    return LanguageModel(tuple(names), np.log(counts / counts.sum(axis=0)))


def fit_proportions(like: np.ndarray, weight: np.ndarray, rounds: int = ROUNDS) -> tuple[np.ndarray, float]:
    """EM for mixture weights. like: words x languages; weight: occurrences. Also the
    log-likelihood, relative to that of the scaling of ``like``."""
    total = weight.sum()
    share = np.full(like.shape[1], 1 / like.shape[1])
    for _ in range(rounds):
        joint = like * share
        part = joint / joint.sum(axis=1, keepdims=True)
        new = weight @ part / total
        settled = np.abs(new - share).max() < 1e-4
        share = new
        if settled:
            break
    return share, float(weight @ np.log((like * share).sum(axis=1)))


def choose_languages(logs: np.ndarray, weight: np.ndarray, penalty: float = 1.0) -> np.ndarray:
    """Proportions over all languages (zero for those left out of the set)."""
    n_lang = logs.shape[1]
    out = np.zeros(n_lang)
    single = weight @ logs
    best = int(np.argmax(single))
    out[best] = 1.0
    if n_lang == 1:
        return out
    like = np.exp(np.maximum(logs - logs.max(axis=1, keepdims=True), -60.0))
    top = logs.max(axis=1) @ weight
    cost = 0.5 * penalty * np.log(max(weight.sum(), 2.0))
    share, full = fit_proportions(like, weight)
    if full <= single[best] - top + cost:  # no larger set can pay for itself
        return out
    order = np.lexsort((np.arange(n_lang), -share))
    score = single[best] - top
    for k in range(2, n_lang + 1):
        chosen = np.sort(order[:k])
        part, value = fit_proportions(like[:, chosen], weight)
        if value - cost * (k - 1) > score:
            score = value - cost * (k - 1)
            out[:] = 0
            out[chosen] = part
        if full - cost * k <= score:
            break
    return out


class Identifier:
    """Language proportions of texts; keeps the likelihoods of words it has met."""

    def __init__(self, model: LanguageModel, penalty: float):
        self.model, self.penalty = model, penalty
        self._reset()

    def _reset(self) -> None:
        self.row: dict[str, int] = {}
        self.logs = np.zeros((1024, len(self.model.languages)))
        self.grams = np.zeros(1024, np.int64)

    def _learn(self, words: list[str]) -> None:
        fresh = [w for w in set(words) if w not in self.row]
        if not fresh:
            return
        bins, sizes = trigram_bins(fresh, self.model.bits)
        sums = np.add.reduceat(self.model.logp[bins], np.r_[0, np.cumsum(sizes)[:-1]], axis=0)
        first = len(self.row)
        if first + len(fresh) > len(self.logs):
            spare = first + 2 * len(fresh)
            self.logs = np.vstack([self.logs[:first], np.zeros((spare, self.logs.shape[1]))])
            self.grams = np.r_[self.grams[:first], np.zeros(spare, np.int64)]
        self.logs[first : first + len(fresh)] = sums
        self.grams[first : first + len(fresh)] = sizes
        self.row.update(zip(fresh, range(first, first + len(fresh)), strict=True))

    def shares(self, text: str | None) -> tuple[np.ndarray, float] | None:
        """Proportions over all languages and the fit, or None without letters or languages."""
        words = WORD.findall((text or "").lower())
        if not "".join(words).isalpha():  # numerals such as a superscript two are no letters
            words = [w for w in words if any(map(str.isalpha, w))]
        if not words or not self.model.languages:
            return None
        if len(self.row) > CACHE_WORDS:
            self._reset()
        self._learn(words)
        at, many = np.unique(np.fromiter(map(self.row.__getitem__, words), np.int64, len(words)), return_counts=True)
        logs, weight = self.logs[at], many.astype(float)
        share = choose_languages(logs, weight, self.penalty)
        top = logs.max(axis=1)
        chosen = share > 0
        value = weight @ (top + np.log(np.maximum(np.exp(logs[:, chosen] - top[:, None]) @ share[chosen], 1e-300)))
        return share, float(value + weight @ self.grams[at] * self.model.bits * np.log(2))


def identify(docs: DataFrame, model: LanguageModel, penalty: float = 1.0, keys: tuple[str, ...] = ("doc_id",), text: str = "text") -> DataFrame:
    """``keys`` with lang_pred, score (its proportion), fit and languages (the chosen set,
    largest first, as ``code:proportion``). One pass; the model, whose size is bounded by
    MODEL_NUMBERS, is broadcast as its arrays."""
    shared = docs.sparkSession.sparkContext.broadcast((model.languages, model.logp))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        names, logp = shared.value
        worker = Identifier(LanguageModel(names, logp), penalty)
        for batch in batches:
            pred, score, fit, sets = [], [], [], []
            for value in in_slices(batch.column(len(keys))):
                share, own_fit = worker.shares(value) or (None, None)
                order = [] if share is None else [i for i in np.lexsort((np.arange(share.size), -share)) if share[i] > 0]
                pred.append(names[order[0]] if order else "und")
                score.append(float(min(1.0, share[order[0]])) if order else 0.0)
                fit.append(own_fit)
                sets.append([f"{names[i]}:{share[i]:.4f}" for i in order])
            columns = [pa.array(pred, pa.string()), pa.array(score, pa.float64()), pa.array(fit, pa.float64()), pa.array(sets, pa.list_(pa.string()))]
            yield pa.RecordBatch.from_arrays([*batch.columns[: len(keys)], *columns], [*keys, "lang_pred", "score", "fit", "languages"])

    kinds = [f"{docs.schema[k].dataType.simpleString()}" for k in keys]
    schema = ", ".join(["`" + k.replace("`", "``") + f"` {t}" for k, t in zip(keys, kinds, strict=True)] + ["lang_pred string", "score double", "fit double", "languages array<string>"])
    return docs.select(*map(quoted, keys), text).mapInArrow(run, schema)
