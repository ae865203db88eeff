"""Benchmark decontamination by a positional inverted index, in DataFrame functions only.

Texts are split into words once, and the words written. Terms are hashes of words. The
corpus counts of the tests' terms choose the rarest ones of each window of a test item;
only postings (document, position) of these terms are stored, for phrases and proximity
alike. For a phrase the lists of a window, each shifted by its term's offset in the
window, are intersected: a start that every list supports is a candidate, and all words
are then compared with the document's own, so reported matches are exact phrases.
For proximity the lists of a window's two rarest distinct terms are looked through within
a span of words, and three of its terms then looked for there in any order. Every exact
phrase is such a match too.

Small sides are counted and broadcast within stated bounds; beyond them they are copied
to each of ``SALTS`` salts, so that a frequent term, a passage that many documents share
or a repeated document is spread over that many tasks.

Null texts have no words. An item of fewer words than a window, but not none, is one
window. Items that repeat (same id) act as one item with all their windows. Documents
that repeat (same id and text) each get their result; those without an id are known by
their text.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.llm.common import ascii_lower, fresh, store

#: everything that is neither a letter, a digit nor outside ASCII
BREAKS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
WINDOW = 10
#: rarest terms of a window whose lists are intersected before words are compared
LISTS = 2
#: rarest distinct terms of a window that a proximity match holds, and the words it may span
NEAR_TERMS, SPAN = 3, 20
#: rows of a test table's windows, of its terms, and of matches, that may be broadcast
BROADCAST_WINDOWS = 200_000
BROADCAST_TERMS = 2_000_000
BROADCAST_FOUND = 500_000
#: tasks that a value's rows are dealt to where the other side is too large to broadcast
SALTS = 16


def words(text: Column) -> Column:
    return F.filter(F.split(ascii_lower(F.coalesce(text, F.lit(""))), BREAKS), lambda w: w != "")


def row_key(key: Column, text: Column) -> Column:
    """A document's id as a long, or a hash of its text where it has none."""
    return F.coalesce(key.cast("long"), F.xxhash64(text))


def _match(left: DataFrame, right: DataFrame, on: list[str], fits: bool, how: str = "inner") -> DataFrame:
    """An equi join with a side that is broadcast if it ``fits``, and else copied to salts."""
    if fits:
        return left.join(F.broadcast(right), on, how)
    salted = left.withColumn("__salt", F.pmod(F.monotonically_increasing_id(), F.lit(SALTS)).cast("int"))
    copies = right.withColumn("__salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    return salted.join(copies, [*on, "__salt"], how).drop("__salt")


def _fits(df: DataFrame, bound: int) -> bool:
    return df.count() <= bound


class BenchWindows:
    """Windows (item_id, window_id, ww) of a test table."""

    def __init__(self, tests: DataFrame, size: int = WINDOW, key: str = "item_id", text: str = "text"):
        listed = tests.select(F.col(key).alias("item_id"), words(F.col(text)).alias("w")).where(F.size("w") > 0)
        at = F.sequence(F.lit(0), F.greatest(F.size("w") - size, F.lit(0)))
        rows = listed.withColumn("at", F.explode(at)).select("item_id", F.slice("w", F.col("at") + 1, size).alias("ww")).distinct()
        self.windows = store(rows.withColumn("window_id", F.xxhash64("item_id", "ww")), "test-windows")
        self.fits = _fits(self.windows, BROADCAST_WINDOWS)

    def terms(self) -> DataFrame:
        return self.windows.select(F.explode("ww").alias("word")).select(F.xxhash64("word").alias("term")).distinct()

    def rarest(self, counts: DataFrame, lists: int = LISTS) -> DataFrame:
        """(window_id, nth, offset, term): the ``lists`` rarest places of each window; a
        term that occurs twice in a window gives two places."""
        places = self.windows.select("window_id", F.posexplode("ww").alias("offset", "word"))
        return self._ranked(places, counts).where(F.col("nth") <= lists).select("window_id", "nth", "offset", "term")

    def rarest_sets(self, counts: DataFrame, terms: int) -> DataFrame:
        """(item_id, terms, pair, pair_id): the rarest distinct words of each window, and
        the two rarest of them. Neighbouring windows mostly share theirs."""
        each = self.windows.select("item_id", "window_id", F.explode(F.array_distinct("ww")).alias("word"))
        chosen = self._ranked(each, counts).where(F.col("nth") <= terms).groupBy("item_id", "window_id").agg(F.array_sort(F.collect_list(F.struct("nth", "word")))["word"].alias("terms"))
        return chosen.select("item_id", "terms").distinct().withColumn("pair", F.slice("terms", 1, 2)).withColumn("pair_id", F.xxhash64("pair"))

    def _ranked(self, places: DataFrame, counts: DataFrame) -> DataFrame:
        counted = _match(places.withColumn("term", F.xxhash64("word")), counts, ["term"], _fits(counts, BROADCAST_TERMS), "left")
        return counted.withColumn("nth", F.row_number().over(W.partitionBy("window_id").orderBy(F.coalesce("cnt", F.lit(0)), "word", *(["offset"] if "offset" in places.columns else []))))


def tokenised(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(doc_id, row_key, text_hash, n_words, w) of every row, written."""
    own = docs.select(F.col(key).alias("doc_id"), row_key(F.col(key), F.col(text)).alias("row_key"), F.xxhash64(text).alias("text_hash"), words(F.col(text)).alias("w"))
    return store(own.withColumn("n_words", F.size("w").cast("long")), "tokens")


def _once(tokens: DataFrame) -> DataFrame:
    """``tokens`` with one row of each (row_key, text_hash), so that a document that repeats
    very often is matched once. Only rows that do repeat are shuffled with their words."""
    on = ["row_key", "text_hash"]
    repeated = store(tokens.groupBy(*on).agg(F.count("*").alias("n")).where("n > 1").select(*on), "repeated")
    many = repeated.count()
    if not many:
        return tokens
    alone = tokens.join(F.broadcast(repeated) if many <= BROADCAST_FOUND else repeated, on, "left_anti")
    copies = _match(tokens, repeated, on, many <= BROADCAST_FOUND, "left_semi").dropDuplicates(on)
    return alone.unionByName(copies)


def term_counts(tokens: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, cnt) over all words for the given terms, summed before the shuffle."""
    each = tokens.select(F.explode("w").alias("word")).select(F.xxhash64("word").alias("term"))
    if _fits(terms, BROADCAST_TERMS):
        return each.join(F.broadcast(terms), "term", "left_semi").groupBy("term").agg(F.count("*").alias("cnt"))
    return each.groupBy("term").agg(F.count("*").alias("cnt")).join(terms, "term", "left_semi")


def postings(tokens: DataFrame, terms: DataFrame) -> DataFrame:
    """(term, row_key, pos) of every occurrence of the given terms."""
    each = tokens.select("row_key", F.posexplode("w").alias("pos", "word")).select("row_key", "pos", F.xxhash64("word").alias("term"))
    return _match(each, terms, ["term"], _fits(terms, BROADCAST_TERMS), "left_semi")


class CorpusIndex:
    """What phrases and proximity both read: tokens, and the postings of the rarest terms."""

    def __init__(self, docs: DataFrame, tests: BenchWindows, lists: int = LISTS, near: int = 0, text: str = "text", key: str = "doc_id"):
        self.tests, self.tokens = tests, tokenised(docs, text, key)
        self.once = _once(self.tokens)
        counts = store(term_counts(self.tokens, store(tests.terms(), "test-terms")), "term-counts")
        self.rare = store(tests.rarest(counts, lists), "rarest-terms")
        wanted = self.rare.select("term")
        if near:
            self.sets = store(tests.rarest_sets(counts, near), "term-sets")
            wanted = wanted.union(self.sets.select(F.explode("pair").alias("word")).select(F.xxhash64("word")))
        self.postings = store(postings(self.once, store(wanted.distinct(), "listed-terms")), "postings")

    def in_words(self, found: DataFrame, columns: list[str]) -> DataFrame:
        """``found`` with the text_hash and words of its documents. Few are broadcast, so
        that the words stay where they are."""
        own = self.once.select("row_key", "text_hash", "w")
        joined = own.join(F.broadcast(found), "row_key") if _fits(found, BROADCAST_FOUND) else found.hint("merge").join(own, "row_key")
        return joined.select("row_key", "text_hash", *columns, "w")


def candidate_starts(index: DataFrame, rare: DataFrame, fits: bool) -> DataFrame:
    """(row_key, window_id, start): where the shifted lists of a window all agree."""
    need = rare.groupBy("window_id").agg(F.count("*").alias("need"))
    chosen = rare.join(need, "window_id").select("window_id", "nth", "offset", "term", "need")
    shifted = _match(index, chosen, ["term"], fits).select("row_key", "window_id", (F.col("pos") - F.col("offset")).alias("start"), "need", "nth")
    agreed = shifted.where(F.col("start") >= 0).groupBy("row_key", "window_id", "start").agg(F.bit_or(F.call_function("shiftleft", F.lit(1), F.col("nth").cast("int"))).alias("seen"), F.max("need").alias("need"))
    return agreed.where(F.bit_count("seen") == F.col("need")).select("row_key", "window_id", "start")


def phrase_matches(index: CorpusIndex) -> DataFrame:
    """(row_key, text_hash, start, length, item_id): every exact occurrence of a window."""
    tests = index.tests
    found = store(candidate_starts(index.postings, index.rare, tests.fits), "candidate-starts")
    at = _match(index.in_words(found, ["window_id", "start"]), tests.windows, ["window_id"], tests.fits)
    exact = at.where(F.slice("w", F.col("start") + 1, F.size("ww")) == F.col("ww"))
    return exact.select("row_key", "text_hash", "start", F.size("ww").alias("length"), "item_id").distinct()


def proximity_matches(index: CorpusIndex, span: int = SPAN) -> DataFrame:
    """(row_key, text_hash, item_id, start): the rarest distinct terms of one of the item's
    windows all within ``span`` words, the first of them at ``start``; looser than a phrase,
    for rewritten items. Each look-around is bounded by ``span`` words, so no list is
    gathered whole. The index must be made with ``near`` terms."""
    sets, fits = index.sets, index.tests.fits
    lists = sets.select("pair_id", "pair").distinct().select("pair_id", F.size("pair").alias("need"), F.posexplode("pair").alias("nth", "word")).withColumn("term", F.xxhash64("word")).drop("word")
    hits = _match(index.postings, lists, ["term"], fits).select("row_key", "pair_id", "need", "nth", "pos")
    around = W.partitionBy("row_key", "pair_id").orderBy("pos").rangeBetween(1 - span, span - 1)
    paired = hits.withColumn("second", F.max("nth").over(around)).where((F.col("nth") == 0) & ((F.col("second") == 1) | (F.col("need") == 1)))
    found = store(paired.select("row_key", "pair_id", "pos").distinct(), "proximity-candidates")
    low = F.greatest(F.col("pos") - (span - 1), F.lit(0))
    # only the surroundings go on: their first word is the document's word ``low``
    at = index.in_words(found, ["pair_id", "pos"]).select("row_key", "text_hash", "pair_id", "pos", low.alias("low"), F.slice("w", low + 1, F.lit(2 * span - 1)).alias("w"))
    at = _match(at, sets.drop("pair"), ["pair_id"], fits)
    whole = lambda i: F.array_contains("terms", F.get("w", i)) & (F.size(F.array_except("terms", F.slice("w", i + 1, span))) == 0)
    starts = F.filter(F.sequence(F.lit(0), F.col("pos") - F.col("low")), whole)
    return at.select("row_key", "text_hash", "item_id", F.explode(F.transform(starts, lambda i: F.col("low") + i)).alias("start")).distinct()


def _items(name: str) -> Column:
    return F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias(name)


def contamination(docs: DataFrame, bench: DataFrame, size: int = WINDOW, lists: int = LISTS, near: int = NEAR_TERMS, span: int = SPAN) -> DataFrame:
    """One row per document: doc_id, text_hash, n_words, n_hit (words inside any exact
    occurrence), n_items, items_sha256, contaminated; with ``near`` terms also n_near (items
    with a proximity match) and near_items (their ids, by commas). A changed passage is
    found where one of its windows keeps its rarest terms."""
    index = CorpusIndex(docs, BenchWindows(bench, size), lists, near)
    hits = store(phrase_matches(index), "phrase-matches")
    before = W.partitionBy("row_key", "text_hash").orderBy("start", "length", "item_id").rowsBetween(W.unboundedPreceding, -1)
    new = hits.withColumn("stop", F.col("start") + F.col("length")).withColumn("seen", F.coalesce(F.max("stop").over(before), F.lit(0)))
    counted = F.sum(F.greatest(F.col("stop") - F.greatest("start", "seen"), F.lit(0))).alias("n_hit")
    on = ["row_key", "text_hash"]
    joined = _match(index.tokens.drop("w"), new.groupBy(*on).agg(counted, _items("items")), on, _fits(hits, BROADCAST_FOUND), "left")
    none = F.array().cast("array<string>")
    items = F.coalesce("items", none)
    columns = [
        "doc_id", "text_hash", "n_words",
        F.coalesce("n_hit", F.lit(0)).cast("long").alias("n_hit"),
        F.size(items).cast("long").alias("n_items"),
        F.sha2(F.array_join(items, ","), 256).alias("items_sha256"),
        (F.coalesce("n_hit", F.lit(0)) > 0).alias("contaminated"),
    ]
    if near:
        close = store(proximity_matches(index, span).select(*on, "item_id").distinct(), "proximity-matches")
        joined = _match(joined, close.groupBy(*on).agg(_items("close")), on, _fits(close, BROADCAST_FOUND), "left")
        close_items = F.coalesce("close", none)
        columns += [F.size(close_items).cast("long").alias("n_near"), F.array_join(close_items, ",").alias("near_items")]
    return joined.select(*columns)


def decontaminate(docs: DataFrame, bench: DataFrame, size: int = WINDOW) -> DataFrame:
    """``docs`` without the documents that hold a window of a test item."""
    hits = phrase_matches(CorpusIndex(docs, BenchWindows(bench, size))).select("row_key", "text_hash").distinct()
    bad = store(hits.select(F.col("row_key").alias(fresh("__id", docs)), F.col("text_hash").alias(fresh("__hash", docs))), "contaminated")
    few = _fits(bad, BROADCAST_FOUND)
    same = (row_key(docs["doc_id"], docs["text"]) == bad[bad.columns[0]]) & (F.xxhash64(docs["text"]) == bad[bad.columns[1]])
    return docs.join(F.broadcast(bad) if few else bad, same, "left_anti")
