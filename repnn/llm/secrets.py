"""Secret scan with multipart credential linking, in DataFrame functions only.

Base kinds, always reported: ``assign`` (a keyword, a separator and a value of six or
more characters), ``access`` (an access identifier) and ``hex`` (a long hexadecimal run).
Weak kinds, reported only beside complementary parts: ``id`` (an upper-case identifier)
near a secret (assign or hex) or a key, ``key`` (a long base64-like run) near an access
identifier or an id, ``endpoint`` (a URL) near a base part or near an id and a key that
are near each other. Near means within the weak part's scope: the stretch from ``gap``
characters before it to ``gap`` after it. Weak parts that overlap don't complement each
other, so one run that is both an id and a key stands alone.

The parts are linked by an interval join. Base parts are entered under the cells of
``gap`` characters that they reach, weak parts under those of their scope, so that the
join is an equi-join on (document, cell) with a residual test of the intervals; a cell
holds at most ``gap`` characters' worth of parts, so no document makes it quadratic.

Null text counts as empty. Positions are code points, ends exclusive. Rows are known by a
number that they get when first written, so that repeated rows and null ids are linked one
by one and none gathers in a task; only rows with weak candidates are joined at all.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from repnn.llm.common import quoted, store

# Keywords, separators and alphabets of the base patterns.
WORDS = ("password", "passwd", "secret", "token")


def _either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" for c in word)


KEYWORD = "|".join([*map(_either_case, WORDS), f"{_either_case('api')}_?{_either_case('key')}"])
BASE = {
    "assign": f"({KEYWORD})[\"']?\\x20*[:=]\\x20*[\"']?([A-Za-z0-9+/_.=-]+)",
    "access": "AKIA[A-Z0-9]{16,}",  # same as runs of any length, the short ones dropped
    "hex": "[0-9a-f]{24,}",
}
WEAK = {
    "id": "[A-Z][A-Z0-9]{15,}",
    "key": "[A-Za-z0-9+/]{32,}",
    "endpoint": "https?://[A-Za-z0-9._~:/?#@!$&()*+,;=%-]+",
}
KINDS = [*BASE, *WEAK]
#: base kinds that make a weak kind worth reporting
PARTNERS = {"id": ("assign", "hex"), "key": ("access",), "endpoint": ("assign", "access", "hex")}
GAP = 300
#: lengths are summed in blocks of this many, so that long lists of matches stay cheap
BLOCK = 128


def _running(lengths: Column) -> Column:
    """Sum of all earlier entries, for each entry of an array of ints."""
    n = F.size(lengths)
    blocks = F.transform(F.sequence(F.lit(0), F.floor((n - 1) / BLOCK).cast("int")), lambda b: F.slice(lengths, b * BLOCK + 1, BLOCK))
    total = lambda a: F.aggregate(a, F.lit(0), lambda s, x: s + x)
    sums = F.transform(blocks, total)
    bases = F.transform(sums, lambda _, i: total(F.slice(sums, 1, i)))
    inner = F.zip_with(blocks, bases, lambda block, base: F.transform(block, lambda _, i: base + total(F.slice(block, 1, i))))
    return F.when(n > 0, F.flatten(inner)).otherwise(F.array().cast("array<int>"))


def _spans(text: Column, pattern: str, kind: str, keep: Column | None = None) -> Column:
    """Array of (start, rank of kind, end) of the matches of ``pattern``."""
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    between = F.split(text, pattern, -1)
    pieces = F.zip_with(F.slice(between, 1, F.size(found)), found, lambda a, b: F.struct(F.char_length(a).alias("gap"), F.char_length(b).alias("len")))
    starts = _running(F.transform(pieces, lambda p: p["gap"] + p["len"]))
    rank = KINDS.index(kind)
    spans = F.zip_with(pieces, starts, lambda p, s: F.struct((s + p["gap"]).alias("start"), F.lit(rank).alias("kind"), (s + p["gap"] + p["len"]).alias("end")))
    if keep is not None:
        spans = F.transform(F.filter(F.arrays_zip(spans.alias("span"), keep.alias("keep")), lambda z: z["keep"]), lambda z: z["span"])
    empty = F.array().cast("array<struct<start:int,kind:int,end:int>>")
    return F.when(text.rlike(pattern), spans).otherwise(empty)


def _as_text(spans: Column) -> Column:
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.get(names, s["kind"]), s["start"].cast("string"), s["end"].cast("string"))), ",")


def base_spans(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``__base``: its base spans by start, then kind."""
    body = F.coalesce(F.col(text), F.lit(""))
    values = F.regexp_extract_all(body, F.lit(BASE["assign"]), F.lit(2))
    long_enough = F.transform(values, lambda v: F.char_length(v) >= 6)
    parts = [_spans(body, BASE["assign"], "assign", long_enough), _spans(body, BASE["access"], "access"), _spans(body, BASE["hex"], "hex")]
    return docs.withColumn("__base", F.array_sort(F.concat(*parts)))


def weak_spans(docs: DataFrame, text: str = "text") -> DataFrame:
    """``docs`` with ``__weak``: its weak candidates. A text without a base span and
    without both an id and a key can link none, so it gives none."""
    body = F.coalesce(F.col(text), F.lit(""))
    parts = F.concat(*(_spans(body, p, k) for k, p in WEAK.items()))
    empty = F.array().cast("array<struct<start:int,kind:int,end:int>>")
    pairable = body.rlike(WEAK["id"]) & body.rlike(WEAK["key"])
    return docs.withColumn("__weak", F.when((F.size("__base") > 0) | pairable, parts).otherwise(empty))


def _link(scanned: DataFrame, gap: int) -> DataFrame:
    """(row, __linked): the weak spans to report, by the interval join."""
    keys = ["row"]
    part = lambda name: scanned.where(F.size("__weak") > 0).select("row", F.explode(name).alias("p")).select("row", "p.start", "p.kind", "p.end")
    cells = lambda low, high: F.explode(F.sequence(F.floor(low / gap), F.floor(high / gap)))
    strong = part("__base")
    weak = part("__weak").distinct()
    # what a base span covers is that span, not a weak part of its own
    wide = strong.select(*keys, F.col("start").alias("b_start"), F.col("kind").alias("b_kind"), F.col("end").alias("b_end"), cells(F.col("start"), F.col("end")).alias("cell"))
    own = weak.withColumn("cell", cells(F.col("start"), F.col("end"))).alias("w").join(
        wide.alias("b"), (F.col("w.row") == F.col("b.row")) & (F.col("w.cell") == F.col("b.cell")) & (F.col("w.start") < F.col("b_end")) & (F.col("b_start") < F.col("w.end")), "left_semi"
    ).select(*keys, "start", "kind", "end").distinct()
    weak = weak.join(own, ["row", "start", "kind", "end"], "left_anti")
    mates = F.create_map(*(x for k, v in PARTNERS.items() for x in (F.lit(KINDS.index(k)), F.array(*(F.lit(KINDS.index(p)) for p in v)))))
    scoped = weak.withColumn("cell", cells(F.col("start") - gap, F.col("end") + gap)).withColumn("mates", mates[F.col("kind")])
    hit = scoped.alias("w").join(
        wide.alias("b"),
        (F.col("w.row") == F.col("b.row")) & (F.col("w.cell") == F.col("b.cell"))
        & F.array_contains(F.col("w.mates"), F.col("b_kind")) & (F.col("b_start") <= F.col("w.end") + gap) & (F.col("b_end") >= F.col("w.start") - gap),
        "left_semi",
    )
    # an id and a key in one scope, then endpoints whose scope holds such a pair
    same_cell = (F.col("w.row") == F.col("o.row")) & (F.col("w.cell") == F.col("o.cell"))
    near = lambda o: (F.col(f"{o}start") <= F.col("w.end") + gap) & (F.col(f"{o}end") >= F.col("w.start") - gap) & ((F.col(f"{o}start") >= F.col("w.end")) | (F.col(f"{o}end") <= F.col("w.start")))
    of = lambda kind: F.col("kind") == KINDS.index(kind)
    secret = weak.where(of("key")).withColumn("cell", cells(F.col("start"), F.col("end")))
    pairs = scoped.where(of("id")).alias("w").join(secret.alias("o"), same_cell & near("o."))
    pairs = pairs.select(*(F.col(f"w.{k}") for k in keys), *(F.col(f"{t}.{c}").alias(f"{n}_{c}") for t, n in (("w", "id"), ("o", "key")) for c in ("start", "kind", "end")))
    placed = pairs.withColumn("cell", cells(F.col("id_start"), F.col("id_end")))
    urls = scoped.where(of("endpoint")).alias("w").join(placed.alias("o"), same_cell & near("o.id_") & near("o.key_"), "left_semi")
    columns = [*keys, "start", "kind", "end"]
    paired = [pairs.select(*keys, *(F.col(f"{n}_{c}").alias(c) for c in ("start", "kind", "end"))) for n in ("id", "key")]
    hit = hit.select(*columns).unionByName(urls.select(*columns)).unionByName(paired[0]).unionByName(paired[1])
    return hit.groupBy(*keys).agg(F.collect_set(F.struct("start", "kind", "end")).alias("__linked"))


def _reported(scanned: DataFrame, gap: int, *columns: str) -> DataFrame:
    """``columns`` of the written parts (row, __base, __weak, ...), base and spans: base spans
    and linked weak ones, in order."""
    none = F.array().cast("array<struct<start:int,kind:int,end:int>>")
    plain = scanned.where(F.size("__weak") == 0).select(*columns, F.col("__base").alias("base"), F.col("__base").alias("spans"))
    linked = scanned.where(F.size("__weak") > 0).join(_link(scanned, gap), "row", "left")
    spans = F.array_sort(F.concat("__base", F.coalesce("__linked", none)))
    return plain.unionByName(linked.select(*columns, F.col("__base").alias("base"), spans.alias("spans")))


def scan_secrets(docs: DataFrame, text: str = "text", gap: int = GAP) -> DataFrame:
    """doc_id, base (array of spans), spans (base and linked weak ones) for every row. The
    scan's small result is written, so texts are read once."""
    ready = weak_spans(base_spans(docs.select("doc_id", text), text), text)
    scanned = store(ready.select("doc_id", F.monotonically_increasing_id().alias("row"), "__base", "__weak"), "secret-parts")
    return _reported(scanned, gap, "doc_id")


def digest(scan: DataFrame) -> DataFrame:
    """The reported columns of a scan."""
    many = lambda kind: F.size(F.filter("base", lambda s: s["kind"] == KINDS.index(kind))).cast("long")
    return scan.select(
        "doc_id",
        *(many(k).alias(f"n_{k}") for k in BASE),
        F.sha2(_as_text(F.col("base")), 256).alias("base_sha256"),
        _as_text(F.col("spans")).alias("spans"),
    )


def redact(docs: DataFrame, text: str = "text", gap: int = GAP, mark: str = "[secret]") -> DataFrame:
    """``docs`` with every reported span replaced by ``mark``; n_chars, where present,
    follows. Overlapping spans become one mark. Columns and all other rows stay."""
    columns = docs.columns
    carried = [quoted(c) for c in columns if c != text]
    rows = docs.select(F.struct(*carried).alias("__row"), F.col(text).alias("body"), F.monotonically_increasing_id().alias("row"))
    scanned = store(weak_spans(base_spans(rows, "body"), "body"), "secret-parts")  # beside the texts: few rows move
    joined = _reported(scanned, gap, "__row", "body")
    own = F.when(F.size("spans") > 0, F.col("spans"))
    reach = F.transform(own, lambda _, i: F.array_max(F.transform(F.slice(own, 1, i), lambda p: p["end"])))
    # text between the spans seen so far and the next; empty where they overlap
    parts = F.zip_with(own, reach, lambda p, end: F.when(
        end.isNull() | (p["start"] >= end),
        F.concat(F.substring(F.col("body"), F.coalesce(end, F.lit(0)) + 1, p["start"] - F.coalesce(end, F.lit(0))), F.lit(mark)),
    ).otherwise(F.lit("")))
    tail = F.substring(F.col("body"), F.array_max(F.transform(own, lambda p: p["end"])) + 1, F.lit(2**31 - 1))
    cleaned = F.when(own.isNull(), F.col("body")).otherwise(F.concat(F.array_join(parts, ""), tail))
    chosen = {c: F.col("__row")[c] for c in columns if c != text} | {text: cleaned}
    if "n_chars" in columns:
        chosen["n_chars"] = F.when(own.isNull(), F.col("__row")["n_chars"]).otherwise(F.char_length(cleaned)).cast(docs.schema["n_chars"].dataType)
    return joined.select(*(chosen[c].alias(c) for c in columns))
