"""Near duplicates by a multi-index Hamming join of b-bit MinHash signatures.

A document's set holds its distinct shingles of ``words`` words. Its signature has
``CHUNKS * SLOTS`` minimum hashes of ``BITS`` bits, a long for each chunk. Two signatures
that differ in at most ``CHUNKS * (ERRORS + 1) - 1`` slots agree in some chunk up to
``ERRORS`` slots (pigeonhole). With one error allowed, each chunk is entered once for each
slot it may get wrong, that slot left out; documents that share such a key are compared.
All pairs within that distance share a key, and pairs of similarity 0.8 fail to with a
probability under (1 - 0.737) ** CHUNKS, about 1e-7 (each chunk agrees up to one slot with
probability 0.8**5 + 5 * 0.2 * 0.8**4 = 0.737).

Documents with equal sets form a class through the digest of the set; only the smallest
id of a class is searched. Groups under a key aren't expanded into pairs:

1. every member votes for one leader, the smallest id of the group it shares most keys
   with, and is paired with it; pairs are confirmed on the full sets of shingles, and
   confirmed links are contracted to components;
2. groups that still hold several components are searched across components. A component
   of more than ``LARGE`` members, or else of a leader's close voters, is a *crowd*.
   A document that is close to a member of a large component, by set size and
   signature, asks for the component as a whole; so does a voter for its electorate.
   Members and askers meet in blocks of ``BLOCK_BYTES`` of text, where a task compares
   sizes, sketches and signatures first, then full sets, and reports only links that
   join what it hasn't yet joined. Other pairs with close sketches are confirmed one by
   one.

No key is met by one task alone: what very many rows name (a leader, a root, a set, a
key) is dealt to several tasks by :func:`lookup`, and the pairs of a key with more than
``GROUP`` members are tested block by block.

A pair inside one component needs no check, as it can't change the components; a pair
across components that shares a key and is close is always checked, so no link is lost
and no cap is needed.

Null and empty texts have an empty set and stand alone. Texts of fewer words than a
shingle have their whole sequence as one. Rows that share a doc_id count as one document
with the links of all its texts; each row is returned. Null ids stand alone.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from repnn.llm.common import drop_stored, fresh, in_slices, release_shuffles, store

CHUNKS = 12
SLOTS = 5
ERRORS = 1
BITS = 12
WIDTH = CHUNKS * SLOTS
#: slots in which compared signatures may differ; similarity 0.8 exceeds it with probability 1e-6
FAR = 28
#: bins of the short sketch, and its longs
BINS = 192
CODES = BINS // 32
#: members beyond which a component or electorate is a crowd, and text of a side in a block
LARGE = 64
BLOCK_BYTES = 8 << 20
#: members of a key whose pairs one task tests
GROUP = 1000
#: rows that may name one value before it is dealt to several tasks; of such values the MANY
#: most frequent are dealt (any other is named by less than one in MANY of all rows)
HOT = 256
MANY = 2_000
#: tasks that a value's rows are dealt to at most (each gets a copy of the value's own row)
MOST_PARTS = 4096
#: blocks that a crowd is cut into for the sake of more tasks alone
TASK_BLOCKS, TASK_ROWS = 16, 250
KNOWN_WORDS = 500_000

_rng = np.random.default_rng(20240917)
_MASKS = _rng.integers(0, 2**63, WIDTH, dtype=np.uint64) << np.uint64(1)
_FACTORS = _rng.integers(0, 2**63, WIDTH, dtype=np.uint64) << np.uint64(1) | np.uint64(1)
_KEY_SALTS = _rng.integers(0, 2**63, WIDTH, dtype=np.uint64)


class _Hashes(dict):
    def __missing__(self, word: bytes) -> int:
        import xxhash

        if len(self) > KNOWN_WORDS:
            self.clear()
        self[word] = value = xxhash.xxh3_64_intdigest(word)
        return value


def text_words(text: str | None) -> list[bytes]:
    """ASCII-lowered words between blanks (both ``lower`` and ``split`` of bytes know
    ASCII only)."""
    return (text or "").encode("utf-8", "surrogatepass").lower().split()


def shingle_set(text: str | None, n: int) -> set[bytes]:
    """The full set, as texts, for confirming pairs."""
    w = text_words(text)
    if len(w) < n:
        return {b" ".join(w)} if w else set()
    return set(map(b" ".join, zip(*(w[i:] for i in range(n)), strict=False)))


def shingle_hashes(words: list[bytes], n: int, known: _Hashes) -> np.ndarray:
    """Distinct 64-bit hashes of the shingles, sorted."""
    if not words:
        return np.zeros(0, np.uint64)
    h = np.fromiter(map(known.__getitem__, words), np.uint64, len(words))
    width = min(n, len(words))
    count = len(words) - width + 1
    out = np.full(count, np.uint64(width))
    for i in range(width):
        out = (out ^ h[i : i + count]) * np.uint64(0x9E3779B97F4A7C15)
        out ^= out >> np.uint64(29)
    return np.unique(out)


def signature(hashes: np.ndarray) -> np.ndarray:
    """The top BITS bits of the minimum under each of WIDTH hash functions, by chunk."""
    least = np.empty(WIDTH, np.uint64)
    for i in range(WIDTH):
        least[i] = ((hashes ^ _MASKS[i]) * _FACTORS[i]).min()
    return pack_slots((least >> np.uint64(64 - BITS)).reshape(1, WIDTH))[0]


def pack_slots(slots: np.ndarray) -> np.ndarray:
    """Rows of WIDTH slots as rows of CHUNKS longs."""
    parts = slots.reshape(len(slots), CHUNKS, SLOTS).astype(np.int64)
    return sum(parts[:, :, j] << (BITS * j) for j in range(SLOTS))


def unpack_slots(sig: np.ndarray) -> np.ndarray:
    return np.concatenate([(sig >> (BITS * j)) & ((1 << BITS) - 1) for j in range(SLOTS)], axis=1).astype(np.uint16)


def masked_keys(sig: np.ndarray) -> np.ndarray:
    """WIDTH keys of each signature (rows): chunk c without its slot j is key c * SLOTS + j,
    mixed with its number."""
    keys = np.stack([sig & ~(((1 << BITS) - 1) << (BITS * j)) for j in range(SLOTS)], axis=2)
    out = keys.reshape(len(sig), WIDTH).astype(np.uint64) ^ _KEY_SALTS
    out *= np.uint64(0xD6E8FEB86659FD93)
    out ^= out >> np.uint64(32)
    out *= np.uint64(0xD6E8FEB86659FD93)
    return out.view(np.int64)


def code(hashes: np.ndarray) -> np.ndarray:
    """A short sketch for comparing documents inside joins: the range of hashes is cut into
    BINS bins, and each keeps two bits of its smallest hash (0 for an empty bin), 32 bins
    to a long. The set's hashes come sorted."""
    edges = np.arange(BINS, dtype=np.uint64) * np.uint64((1 << 64) // BINS)
    at = np.searchsorted(hashes, edges)
    ends = np.r_[at[1:], hashes.size]
    least = hashes[np.minimum(at, hashes.size - 1)] * np.uint64(0xD6E8FEB86659FD93)
    bits = np.where(at < ends, (least >> np.uint64(32)) % np.uint64(3) + np.uint64(1), np.uint64(0))
    return np.bitwise_or.reduce(bits.reshape(CODES, 32) << (np.uint64(2) * np.arange(32, dtype=np.uint64)), axis=1).view(np.int64)


def _codes(prefix: str) -> list[Column]:
    return [F.col(f"{prefix}{i}") for i in range(CODES)]


def _as_codes(df: DataFrame, prefix: str) -> list[Column]:
    return [F.get(df["code"], i).alias(f"{prefix}{i}") for i in range(CODES)]


def bins_apart(a: list[Column], b: list[Column]) -> tuple[Column, Column]:
    """(bins that differ, bins that either fills), by bit operations on two-bit fields."""
    filled = lambda x: F.bit_count(x.bitwiseOR(F.shiftrightunsigned(x, 1)).bitwiseAND(F.lit(0x5555555555555555)))
    pairs = list(zip(a, b, strict=True))
    return sum((filled(x.bitwiseXOR(y)) for x, y in pairs), F.lit(0)), sum((filled(x.bitwiseOR(y)) for x, y in pairs), F.lit(0))


def signatures(docs: DataFrame, n: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(doc_id, n_bytes, n_shingles, set_hash, sig, code) of every row; the last three are
    null for empty sets. One pass over the texts, no shuffle."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import xxhash

        known = _Hashes()
        for batch in batches:
            sizes, digests, sigs, codes = [], [], [], []
            for value in in_slices(batch.column(2)):
                hashes = shingle_hashes(text_words(value), n, known)
                sizes.append(hashes.size)
                digests.append(xxhash.xxh3_128_hexdigest(hashes.tobytes()) if hashes.size else None)
                sigs.append(signature(hashes) if hashes.size else None)
                codes.append(code(hashes) if hashes.size else None)
            yield pa.RecordBatch.from_arrays(
                [*batch.columns[:2], pa.array(sizes, pa.int64()), pa.array(digests, pa.string()), pa.array(sigs, pa.list_(pa.int64())), pa.array(codes, pa.list_(pa.int64()))],
                ["doc_id", "n_bytes", "n_shingles", "set_hash", "sig", "code"],
            )

    size = F.octet_length(F.coalesce(F.col(text), F.lit(""))).cast("long")
    return docs.select(F.col(key).cast("long").alias("doc_id"), size.alias("n_bytes"), text).mapInArrow(run, "doc_id bigint, n_bytes bigint, n_shingles bigint, set_hash string, sig array<bigint>, code array<bigint>")


def hot_values(rows: DataFrame, column: str, most: int = HOT) -> dict[int, list]:
    """Values of a column that more than ``most`` rows have, by the number of tasks (a power
    of two) each is dealt to; at most MANY values reach the driver."""
    return _by_parts(rows.groupBy(F.col(column).alias("hot")).agg(F.count("*").alias("n")), most)


def _by_parts(counts: DataFrame, most: int) -> dict[int, list]:
    many = counts.where((F.col("n") > most) & F.col("hot").isNotNull()).orderBy(F.desc("n"), "hot").limit(MANY).collect()
    out: dict[int, list] = {}
    for r in many:
        out.setdefault(min(1 << (-(-r["n"] // most) - 1).bit_length(), MOST_PARTS), []).append(r["hot"])
    return out


def lookup(rows: DataFrame, column: str, table: DataFrame, deal: str, how: str = "inner", hot: dict[int, list] | None = None) -> DataFrame:
    """``rows`` with the columns of the ``table`` rows of the same ``column``. A hot value
    is dealt by the hash of ``deal`` to several tasks, each with a copy of its table rows."""
    hot = hot_values(rows, column) if hot is None else hot
    if not hot:
        return rows.join(table, column, how)
    parts = F.lit(1)
    for number, values in hot.items():
        parts = F.when(F.col(column).isin(values), number).otherwise(parts)
    left = rows.withColumn("__part", F.pmod(F.xxhash64(deal), parts).cast("int"))
    right = table.withColumn("__part", F.explode(F.sequence(F.lit(0), parts - 1)))
    return left.join(right, [column, "__part"], how).drop("__part")


def key_rows(reps: DataFrame) -> DataFrame:
    """(key, id): the masked chunks of each signature."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 2000):
                part = batch.slice(at, 2000)
                sig = part.column(1).flatten().to_numpy().reshape(-1, CHUNKS)
                ids = np.repeat(part.column(0).to_numpy(), WIDTH)
                yield pa.RecordBatch.from_arrays([pa.array(masked_keys(sig).ravel()), pa.array(ids)], ["key", "id"])

    return reps.select("id", "sig").mapInArrow(run, "key bigint, id bigint")


def confirm(pairs: DataFrame, docs: DataFrame, n: int, percent: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The pairs (a, b) whose full shingle sets have 100 * common >= percent * union."""
    texts = lambda c: docs.select(F.col(key).cast("long").alias(c), F.col(text).alias(f"body_{c}"))
    one = lookup(pairs, "a", texts("a"), "b")
    two = lookup(one, "b", texts("b"), "a", hot=hot_values(pairs, "b")).select("a", "b", "body_a", "body_b")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        last, held = None, set()
        for batch in batches:
            keep = np.zeros(batch.num_rows, bool)
            b_ids = batch.column(1).to_pylist()
            for i, (x, y) in enumerate(zip(in_slices(batch.column(2)), in_slices(batch.column(3)), strict=True)):
                if last != (b_ids[i], y):
                    last, held = (b_ids[i], y), shingle_set(y, n)
                own = shingle_set(x, n)
                common = len(own & held)
                keep[i] = bool(common) and 100 * common >= percent * (len(own) + len(held) - common)
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1)], ["a", "b"]).filter(pa.array(keep))

    return two.mapInArrow(run, "a bigint, b bigint").distinct()


def contract(links: DataFrame) -> DataFrame:
    """(id, root) for every id with a link; root names its component (not its smallest id).

    Ids get hashed ranks. In each round an id points at the best rank among itself and
    its neighbours, then at where that one points; links between what is left go to the
    next round. At least half the ids of a component vanish each round, so rounds are
    logarithmic even for chains. Every round's small tables are written, not cached.
    """
    rank = lambda c: F.struct(F.xxhash64(c).alias("h"), F.col(c).alias("id"))
    edges = store(links.select("a", "b").where("a <> b").distinct(), "links")
    labels = None
    while True:
        both = edges.union(edges.select("b", "a"))
        near = both.groupBy(F.col("a").alias("id")).agg(F.min(rank("b")).alias("best"))
        point = near.select("id", F.when(F.col("best") < rank("id"), F.col("best.id")).otherwise(F.col("id")).alias("up"))
        point = store(point, "pointers")
        if labels is None and point.isEmpty():
            return point.select("id", F.col("up").alias("root"))
        twice = lookup(point, "up", point.select(F.col("id").alias("up"), F.col("up").alias("__up")), "id")
        jump = store(twice.select("id", F.col("__up").alias("up")), "jumps")
        if labels is None:
            new = jump.select("id", F.col("up").alias("root"))
        else:
            new = lookup(labels, "root", jump.select(F.col("id").alias("root"), "up"), "id", "left").select("id", F.coalesce("up", "root").alias("root"))
        new = store(new, "labels")
        old_labels, labels = labels, new
        to = lambda c: jump.select(F.col("id").alias(c), F.col("up").alias(f"{c}_up"))
        moved = lookup(lookup(edges, "a", to("a"), "b"), "b", to("b"), "a", hot=hot_values(edges, "b"))
        left = moved.select(F.least("a_up", "b_up").alias("a"), F.greatest("a_up", "b_up").alias("b")).where("a <> b").distinct()
        left = store(left, "links")
        drop_stored(edges, point, jump, *([old_labels] if old_labels is not None else []))
        edges = left
        if edges.isEmpty():
            return labels


def _near(percent: int) -> Column:
    """Whether (m, p..) and (k, q..), sizes and codes of two documents, can be linked: set
    sizes within the ratio, and bins that differ within 4.6 deviations of what documents
    at the threshold show (a differing bin keeps equal bits in one case of three)."""
    differ, filled = bins_apart(_codes("p"), _codes("q"))
    rate = (1 - percent / 100) * 2 / 3
    bound = rate * filled + 4.6 * F.sqrt(rate * (1 - rate) * filled) + 1
    return (100 * F.least("m", "k") >= percent * F.greatest("m", "k")) & (differ <= bound)


def _close(pairs: DataFrame, sigs: DataFrame, percent: int) -> DataFrame:
    """Pairs that can be linked by size and sketch."""
    of = lambda c, size, prefix: sigs.select(F.col("id").alias(c), F.col("n_shingles").alias(size), *_as_codes(sigs, prefix))
    one = lookup(pairs, "a", of("a", "m", "p"), "b")
    two = lookup(one, "b", of("b", "k", "q"), "a", hot=hot_values(pairs, "b"))
    return two.where(_near(percent)).select("a", "b").distinct()


def crowds(labels: DataFrame, stars: DataFrame) -> DataFrame:
    """(id, root, crowd, linked): members of components larger than LARGE, or voters
    (a for b) of leaders with more than LARGE that aren't in one."""
    sized = lookup(labels, "root", labels.groupBy("root").agg(F.count("*").alias("n")), "id")
    linked = sized.where(F.col("n") > LARGE).select("id", "root", F.xxhash64(F.lit("component"), "root").alias("crowd"), F.lit(True).alias("linked"))
    votes = stars.select(F.col("a").alias("id"), F.col("b").alias("leader"))
    leaders = votes.select(F.col("leader").alias("id")).distinct().join(votes, "id", "left_anti").withColumn("leader", F.col("id"))
    loose = store(votes.union(leaders).join(sized, "id", "left").where(F.coalesce("n", F.lit(0)) <= LARGE).drop("n"), "voters")
    many = loose.groupBy("leader").agg(F.count("*").alias("n")).where(F.col("n") > LARGE).select("leader")
    loose = lookup(loose, "leader", many, "id").select("id", F.coalesce("root", "id").alias("root"), F.xxhash64(F.lit("electorate"), "leader").alias("crowd"), F.lit(False).alias("linked"))
    return linked.union(loose)


def across(groups: DataFrame, labels: DataFrame, members: DataFrame, reps: DataFrame, percent: int) -> tuple[DataFrame, DataFrame]:
    """What is left to compare in stored groups (key, id) of several components: pairs (a, b), and
    (u, u_root, crowd) of documents that ask for a crowd. Large components are asked by
    all that are near a member, an electorate only by its own voters."""
    marked = store(groups.select("key", "id").join(labels, "id", "left").select("key", "id", F.coalesce("root", "id").alias("root")), "marked-groups")
    drop_stored(groups)
    release_shuffles(marked.sparkSession)
    mixed = marked.groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi"), F.count("*").alias("g")).where("lo <> hi").select("key", "g")
    sizes = members.groupBy("crowd").agg(F.count("*").alias("n"))
    crowded = lookup(members.select("id", "crowd", "linked"), "crowd", sizes, "id")
    mixed = store(mixed, "mixed-keys")
    hot = _by_parts(mixed.select(F.col("key").alias("hot"), F.col("g").alias("n")), GROUP)
    rows = lookup(marked, "key", mixed, "id", hot=hot).join(crowded, "id", "left")
    rows = store(rows.join(reps.select("id", F.col("n_shingles").alias("m"), *_as_codes(reps, "p")), "id"), "mixed-groups")
    drop_stored(marked)
    release_shuffles(rows.sparkSession)
    small, big = rows.where(F.col("g") <= GROUP), rows.where(F.col("g") > GROUP)
    # of a large key, every block of rows meets every block of rows
    blocks = F.ceil(F.col("g") / GROUP).cast("int")
    own, every = F.pmod(F.xxhash64("id"), blocks).cast("int"), F.explode(F.sequence(F.lit(0), blocks - 1))
    in_row, in_col = big.withColumn("row", own), big.withColumn("col", own)
    found = [
        _tests(small, small, _asking(small, _named(small), ["key"]), ["key"], percent),
        _tests(in_row.withColumn("col", every), in_col.withColumn("row", every), _asking(in_row, _named(big).withColumn("row", every), ["key", "row"]).withColumn("col", every), ["key", "row", "col"], percent),
    ]
    pairs = store(found[0][0].union(found[1][0]).distinct(), "pairs")
    asked = store(found[0][1].union(found[1][1]).distinct(), "askers")
    drop_stored(rows)
    release_shuffles(rows.sparkSession)
    return pairs, asked


def _named(rows: DataFrame) -> DataFrame:
    """The crowds that have members under a key."""
    return rows.where("crowd is not null").select("key", "g", F.col("crowd").alias("t"), F.col("n").alias("t_n"), F.col("linked").alias("t_linked")).distinct()


def _asking(rows: DataFrame, named: DataFrame, on: list[str]) -> DataFrame:
    """``rows`` beside each crowd t they may ask: members of a large component ask larger
    ones only."""
    larger = (F.col("n") < F.col("t_n")) | (F.col("n") == F.col("t_n")) & (F.col("crowd") < F.col("t"))
    may = F.when(F.col("t_linked"), ~F.coalesce("linked", F.lit(False)) | larger).otherwise(F.coalesce(F.col("crowd") == F.col("t"), F.lit(False)))
    return rows.join(named.drop("g"), on).where(may)


def _tests(rows: DataFrame, others: DataFrame, asking: DataFrame, on: list[str], percent: int) -> tuple[DataFrame, DataFrame]:
    """Pairs (a, b) and askers (u, u_root, crowd) among rows that agree in ``on``."""
    other = others.select(*(F.col(c).alias(f"o_{c}") for c in on), F.col("id").alias("y"), F.col("root").alias("y_root"), F.col("crowd").alias("y_crowd"), F.col("linked").alias("y_linked"), F.col("m").alias("k"), *(F.col(f"p{i}").alias(f"q{i}") for i in range(CODES)))
    same = reduce(Column.__and__, (F.col(c) == F.col(f"o_{c}") for c in on))
    near = (F.col("root") != F.col("y_root")) & _near(percent)
    apart = F.col("crowd").isNull() | F.col("y_crowd").isNull() | (F.col("crowd") != F.col("y_crowd"))
    loose, other_loose = rows.where("not coalesce(linked, false)"), other.where("not coalesce(y_linked, false)")
    free = loose.join(other_loose, same & (F.col("id") > F.col("y")) & apart & near)
    # the crowd is compared outside the equi-join key, so that rows dealt by key stay in place
    asked = asking.join(other.where("y_crowd is not null"), same & (F.col("t").bitwiseXOR(F.col("y_crowd")) == 0) & near, "left_semi")
    return free.select(F.col("id").alias("a"), F.col("y").alias("b")), asked.select(F.col("id").alias("u"), F.col("root").alias("u_root"), F.col("t").alias("crowd"))


def _fields(x: np.ndarray) -> np.ndarray:
    """Two-bit fields in use, for each row of longs."""
    bits = x.view(np.uint64)
    return np.bitwise_count((bits | bits >> np.uint64(1)) & np.uint64(0x5555555555555555)).sum(axis=1, dtype=np.int64)


def confirm_in_blocks(asked: DataFrame, members: DataFrame, reps: DataFrame, docs: DataFrame, n: int, percent: int, key: str = "doc_id", text: str = "text") -> DataFrame:
    """(a, b): links between askers (u, u_root, crowd) and members of the crowd, enough to
    join all that are linked. Both sides are dealt to blocks of about BLOCK_BYTES of text
    and every two blocks meet in one task, which reports fewer links than it has rows."""
    facts = reps.select("id", "n_bytes", "n_shingles", "sig", "code")
    inside = store(members.select("id", "root", "crowd").join(facts, "id"), "crowd-members")
    outside = store(asked.select(F.col("u").alias("id"), F.col("u_root").alias("root"), "crowd").join(facts, "id"), "crowd-askers")
    cut = F.greatest(F.ceil(F.sum("n_bytes") / BLOCK_BYTES), F.least(F.ceil(F.count("*") / TASK_ROWS), F.lit(TASK_BLOCKS)), F.lit(1)).cast("int")
    blocks = lambda df, name: df.groupBy("crowd").agg(cut.alias(name))
    plan = store(blocks(inside, "rows").join(blocks(outside, "cols"), "crowd"), "block-plan")
    deal = lambda parts: F.pmod(F.xxhash64("id"), F.col(parts)).cast("int")
    every = lambda parts: F.explode(F.sequence(F.lit(0), F.col(parts) - 1))
    texts = docs.select(F.col(key).cast("long").alias("id"), F.col(text).alias("body"))

    def side(df: DataFrame, row: Column, col: Column, prefix: str) -> DataFrame:
        rows = lookup(df, "crowd", plan, "id").join(texts, "id")
        return rows.select("crowd", row.alias("row"), col.alias("col"), *(F.col(c).alias(prefix + c) for c in ("id", "root", "body", "n_shingles", "sig", "code")))

    left = side(inside, deal("rows"), every("cols"), "m_")
    right = side(outside, every("rows"), deal("cols"), "u_")
    rate = (1 - percent / 100) * 2 / 3

    def run(crowd: pa.Table, outside: pa.Table) -> pa.Table:
        found_a, found_b = [], []
        if crowd.num_rows and outside.num_rows:
            parent: dict[int, int] = {}

            def find(x: int) -> int:
                while (up := parent.setdefault(x, x)) != x:
                    parent[x] = parent[up]
                    x = parent[x]
                return x

            known = _Hashes()
            sets = [shingle_hashes(text_words(x), n, known) for x in in_slices(crowd["m_body"].combine_chunks())]
            ids, roots, size = crowd["m_id"].to_pylist(), crowd["m_root"].to_pylist(), crowd["m_n_shingles"].to_numpy()
            slots = unpack_slots(np.array(crowd["m_sig"].to_pylist(), np.int64))
            codes = np.array(crowd["m_code"].to_pylist(), np.int64)
            bodies = outside["u_body"].combine_chunks()
            for at, (u, u_root, m, sig, code_) in enumerate(zip(*(outside[f"u_{c}"].to_pylist() for c in ("id", "root", "n_shingles", "sig", "code")), strict=True)):
                apart = (slots != unpack_slots(np.array([sig], np.int64))).sum(axis=1)
                own_code = np.array(code_, np.int64)
                differ, filled = _fields(codes ^ own_code), _fields(codes | own_code)
                may = (apart <= FAR) & (100 * np.minimum(size, m) >= percent * np.maximum(size, m)) & (differ <= rate * filled + 4.6 * np.sqrt(rate * (1 - rate) * filled) + 1)
                near = np.flatnonzero(may)
                if not near.size:
                    continue
                body = bodies[at].as_py()
                own = shingle_hashes(text_words(body), n, known)
                whole = None
                for i in near[np.argsort(apart[near], kind="stable")]:
                    if find(u_root) == find(roots[i]):
                        continue
                    common = np.intersect1d(own, sets[i], assume_unique=True).size
                    if not common or 100 * common < percent * (own.size + sets[i].size - common):
                        continue
                    whole = shingle_set(body, n) if whole is None else whole  # a link is confirmed on the sets themselves
                    other = shingle_set(crowd["m_body"][int(i)].as_py(), n)
                    common = len(whole & other)
                    if 100 * common >= percent * (len(whole) + len(other) - common):
                        parent[find(u_root)] = find(roots[i])
                        found_a.append(u)
                        found_b.append(ids[i])
        return pa.table({"a": pa.array(found_a, pa.int64()), "b": pa.array(found_b, pa.int64())})

    both = left.groupBy("crowd", "row", "col").cogroup(right.groupBy("crowd", "row", "col"))
    return both.applyInArrow(run, "a bigint, b bigint")


def components(docs: DataFrame, words: int = 5, percent: int = 80, key: str = "doc_id", text: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id (smallest id reachable), kept, for every row."""
    signed = store(signatures(docs, words, key, text), "signatures")
    filled = signed.where("set_hash is not null and doc_id is not null")
    classes = store(filled.groupBy("set_hash").agg(F.min("doc_id").alias("id")), "classes")
    reps = store(filled.join(classes, (filled["set_hash"] == classes["set_hash"]) & (filled["doc_id"] == classes["id"]), "left_semi").select(F.col("doc_id").alias("id"), "n_bytes", "n_shingles", "sig", "code").distinct(), "representatives")
    keys = key_rows(reps)
    shared = store(keys.groupBy("key").agg(F.min("id").alias("leader"), F.max("id").alias("last"), F.count("*").alias("n")).where("leader <> last").drop("last"), "shared-keys")
    hot = _by_parts(shared.withColumnRenamed("key", "hot"), GROUP)
    groups = store(lookup(keys, "key", shared.drop("n"), "id", hot=hot), "groups")
    drop_stored(shared)
    release_shuffles(docs.sparkSession)
    votes = groups.where("id <> leader").groupBy("id", "leader").agg(F.count("*").alias("n"))
    stars = store(votes.groupBy("id").agg(F.max(F.struct("n", (-F.col("leader")).alias("m")))["m"].alias("m")).select(F.col("id").alias("a"), (-F.col("m")).alias("b")), "stars")
    stars = store(_close(stars, reps, percent), "close-stars")
    first = store(confirm(stars, docs, words, percent, key, text), "links")
    release_shuffles(docs.sparkSession)
    # rows that share an id but not a set stand in several classes: one document
    several = filled.groupBy("doc_id").agg(F.min("set_hash").alias("lo"), F.max("set_hash").alias("hi")).where("lo <> hi").select("doc_id")
    joined = filled.join(several, "doc_id", "left_semi").join(classes, "set_hash").where("doc_id <> id").select(F.col("doc_id").alias("a"), F.col("id").alias("b"))
    first = first.union(joined).distinct()
    labels = contract(first)
    members = store(crowds(labels, stars), "crowds")
    pairs, asked = across(groups, labels, members, reps, percent)
    rest = store(confirm(pairs, docs, words, percent, key, text), "links")
    if not asked.isEmpty():
        rest = rest.union(store(confirm_in_blocks(asked, members, reps, docs, words, percent, key, text), "links"))
    if not rest.isEmpty():
        labels = contract(store(first.union(rest).distinct(), "links"))
    smallest = labels.groupBy("root").agg(F.min("id").alias("component_id"))
    named = lookup(labels, "root", smallest, "id").select("id", "component_id")
    named = classes.join(named, "id", "left").select("set_hash", F.coalesce("component_id", "id").alias("component_id"))
    columns = signed.select("doc_id", "n_shingles", "set_hash")
    alone = columns.where("set_hash is null").withColumn("component_id", F.col("doc_id"))
    whole = lookup(columns.where("set_hash is not null"), "set_hash", named, "doc_id", "left").select(alone.columns).union(alone)
    component = F.coalesce("component_id", "doc_id")
    return whole.select("doc_id", "n_shingles", component.alias("component_id"), F.coalesce(F.col("doc_id") == component, F.lit(True)).alias("kept"))


def deduplicate(docs: DataFrame, words: int = 5, percent: int = 80) -> DataFrame:
    """``docs`` with one document of each component: that of the smallest id. Rows that
    repeat the id of a document kept with several texts stay as they are."""
    gone = components(docs, words, percent).where("not kept").select(F.col("doc_id").alias(fresh("__gone", docs))).distinct()
    return docs.join(gone, docs["doc_id"] == gone[gone.columns[0]], "left_anti")
