"""Token counts by rank-synchronous merging of ragged symbol arrays.

Texts are cut into pre-tokens; the distinct new pre-tokens of a slice of texts are laid
end to end in one numpy array of symbol ids. In each round every sequence finds the
lowest-ranked adjacent pair it holds, and all sequences merge theirs at once; a sequence
without a ranked pair is finished. What is left of each is its token count, which is
remembered, since natural text repeats its words.

Null text counts as empty (0 bytes, 0 tokens). Repeated rows are counted one by one.
"""

from __future__ import annotations

import json
import unicodedata
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from repnn.llm.common import in_slices, quoted

#: distinct pre-tokens whose counts a worker keeps before it starts afresh
CACHE_ENTRIES = 300_000
#: characters of text whose pre-tokens are held at once
SLICE_CHARS = 1_000_000


def _byte_alphabet() -> list[str]:
    """The printable stand-in of each byte in byte-level vocabularies."""
    plain = {*range(33, 127), *range(161, 173), *range(174, 256)}
    spare = iter(range(256, 512))
    return [chr(b) if b in plain else chr(next(spare)) for b in range(256)]


def load_tables(path: str) -> dict:
    """Arrays of a byte-level BPE vocabulary file with a word-end suffix (read on the driver)."""
    with open(path, encoding="utf-8") as file:
        spec = json.load(file)
    model, suffix = spec["model"], spec["model"]["end_of_word_suffix"] or ""
    vocab, alphabet = model["vocab"], _byte_alphabet()
    pairs = [p if isinstance(p, list) else p.split(" ") for p in model["merges"]]
    left = np.array([vocab[a] for a, _ in pairs], np.int64)
    right = np.array([vocab[b] for _, b in pairs], np.int64)
    made = np.array([vocab[a + b] for a, b in pairs], np.int64)
    width = len(vocab) + 1
    keys = left * width + right
    order = np.argsort(keys, kind="stable")
    split = next(p for p in spec["pre_tokenizer"]["pretokenizers"] if p["type"] == "Split")
    return {
        "width": width,
        "keys": keys[order],
        "ranks": order.astype(np.int64),
        "made": made[order],
        "inner": np.array([vocab[c] for c in alphabet], np.int64),
        "last": np.array([vocab[c + suffix] for c in alphabet], np.int64),
        "pattern": split["pattern"]["Regex"].replace(r"\s", r"\p{White_Space}"),
        "special": [t["content"] for t in spec["added_tokens"] if t["special"]],
    }


def merge_counts(words: list[bytes], tables: dict) -> np.ndarray:
    """Symbols that survive in each word when all its merges are done."""
    lengths = np.fromiter(map(len, words), np.int64, len(words))
    counts = lengths.copy()
    live = np.flatnonzero(lengths > 0)
    if not live.size:
        return counts
    raw = np.frombuffer(b"".join(words), np.uint8)
    sizes = lengths[live]
    ends = np.cumsum(sizes)
    ids = tables["inner"][raw]
    ids[ends - 1] = tables["last"][raw[ends - 1]]
    keys, ranks, made, width = (tables[k] for k in ("keys", "ranks", "made", "width"))
    none = np.int64(len(keys))
    owner = np.repeat(np.arange(live.size), sizes)

    def ranked(pairs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        at = np.minimum(np.searchsorted(keys, pairs), len(keys) - 1)
        return np.where(keys[at] == pairs, ranks[at], none), at

    while ids.size > 1:
        inside = owner[1:] == owner[:-1]
        rank, at = ranked(ids[:-1] * width + ids[1:])
        rank[~inside] = none
        starts = np.flatnonzero(np.r_[True, ~inside])
        lowest = np.minimum.reduceat(np.r_[rank, none], starts)
        sequence = np.cumsum(np.r_[True, ~inside]) - 1
        hit = np.r_[rank, none] == lowest[sequence]
        hit &= np.r_[rank, none] < none
        if not hit.any():
            break
        # in a run such as x x x only every second pair can merge, from the left
        where = np.flatnonzero(hit)
        fresh = np.r_[True, np.diff(where) > 1]
        first = where[np.maximum.accumulate(np.where(fresh, np.arange(where.size), 0))]
        where = where[(where - first) % 2 == 0]
        ids[where] = made[at[where]]
        gone = np.zeros(ids.size, bool)
        gone[where + 1] = True
        keep = ~gone & (lowest[sequence] < none)
        finished = starts[lowest == none]
        counts[live[owner[finished]]] = np.diff(np.r_[starts, ids.size])[lowest == none]
        ids, owner = ids[keep], owner[keep]
    if ids.size:
        left, many = np.unique(owner, return_counts=True)
        counts[live[left]] = many
    return counts


class Counter:
    """Counts tokens of texts; keeps the counts of pre-tokens it has met."""

    def __init__(self, tables: dict):
        import regex

        self.tables, self.known = tables, {}
        self.find = regex.compile(tables["pattern"]).findall
        self.cut = regex.compile("|".join(map(regex.escape, tables["special"]))) if tables["special"] else None

    def pieces(self, text: str) -> tuple[list[str], int]:
        parts = self.cut.split(text) if self.cut else [text]
        out: list[str] = []
        for part in parts:
            if part:
                part = part if part.isascii() else unicodedata.normalize("NFC", part).replace("Σ", "σ")
                out += self.find(part.lower())
        return out, len(parts) - 1

    def counts(self, texts: Iterable[str | None]) -> list[int]:
        out: list[int] = []
        held: list[tuple[list[str], int]] = []
        size = 0
        for text in texts:
            held.append(self.pieces(text or ""))
            size += len(text or "")
            if size >= SLICE_CHARS:
                out += self._flush(held)
                held, size = [], 0
        return out + self._flush(held)

    def _flush(self, held: list[tuple[list[str], int]]) -> list[int]:
        if len(self.known) > CACHE_ENTRIES:
            self.known.clear()
        fresh = [w for w in {w for pieces, _ in held for w in pieces} if w not in self.known]
        if fresh:
            got = merge_counts([w.encode("utf-8", "surrogatepass") for w in fresh], self.tables)
            self.known.update(zip(fresh, got.tolist(), strict=True))
        count = self.known.__getitem__
        return [sum(map(count, pieces)) + extra for pieces, extra in held]


def count_tokens(docs: DataFrame, path: str, text: str = "text", limit: int = 2048, keys: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """``keys`` of every row with n_bytes, n_tokens and over_limit (n_tokens > ``limit``).

    One pass without a shuffle. The vocabulary's arrays (about 1 MB, as large as the
    file says and no larger with the data) are broadcast.
    """
    spark = docs.sparkSession
    shared = spark.sparkContext.broadcast(load_tables(path))
    source = docs.select(*map(quoted, keys), F.coalesce(quoted(text), F.lit("")).alias("__text"))
    kinds = ["`" + k.replace("`", "``") + f"` {docs.schema[k].dataType.simpleString()}" for k in keys]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = Counter(shared.value)
        for batch in batches:
            column = batch.column(len(keys))
            n_bytes = pc.binary_length(column).cast(pa.int64())
            n_tokens = counter.counts(in_slices(column))
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[: len(keys)], n_bytes, pa.array(n_tokens, pa.int64())],
                [*keys, "n_bytes", "n_tokens"],
            )

    counted = source.mapInArrow(run, ", ".join([*kinds, "n_bytes bigint", "n_tokens bigint"]))
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
