"""Packing into optimal length buckets.

The global histogram of lengths goes to the driver (as many rows as there are distinct
lengths, which is at most the square root of twice the number of tokens). A dynamic
program over it, with the convex-hull trick, chooses at most ``buckets`` boundaries that
minimise padding exactly. Documents are numbered inside their bucket in the order of
md5(doc_id) and cut into batches of as many as the token budget holds at the bucket's
width. Numbers come from counts of hash blocks plus a rank inside a block, so a bucket
that holds most rows is still spread over all tasks.

Null and empty texts have length 0 and fall in the narrowest bucket. A document wider
than the budget makes a batch of its own. Equal optima take the smaller boundary. Rows
that repeat are packed one by one. Those without an id are dealt by their place in the
table, and so are those of an id that very many rows have, so that any share of rows may
lack one or share one.
"""

from __future__ import annotations

import math
from bisect import bisect_left

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.llm.common import store

WORD = r"[^\x20\x09-\x0D]+"
BUCKETS = 8
TOKEN_BUDGET = 16384
#: rows of a hash block, about
BLOCK_ROWS = 20_000


def n_words(text: Column) -> Column:
    return F.regexp_count(F.coalesce(text, F.lit("")), F.lit(WORD)).cast("long")


def best_boundaries(histogram: list[tuple[int, int]], buckets: int) -> list[int]:
    """Upper bounds of at most ``buckets`` buckets with the least padding.

    histogram: (length, rows), in any order. Cost of a bucket: rows * its bound - tokens.
    With f(j) the least padding of the first j lengths in k buckets, the next f is
    L_j N_j - T_j + min over i of (f(i) + T_i - N_i L_j): lines in i, asked at growing L.
    """
    table = sorted(histogram)
    if not table:
        return []
    size = len(table)
    rows, tokens = [0], [0]
    for length, n in table:
        rows.append(rows[-1] + n)
        tokens.append(tokens[-1] + n * length)
    cost = [0] + [math.inf] * size
    back: list[list[int]] = []
    for _ in range(min(buckets, size)):
        new, come = [math.inf] * (size + 1), [0] * (size + 1)
        hull: list[tuple[int, int, int]] = []  # slope, intercept, i
        first = 0
        for j in range(1, size + 1):
            i = j - 1
            if cost[i] < math.inf:
                m, b = -rows[i], cost[i] + tokens[i]
                while len(hull) - first >= 2:
                    (m1, b1, _), (m2, b2, _) = hull[-2], hull[-1]
                    if (b - b1) * (m1 - m2) <= (b2 - b1) * (m1 - m):
                        hull.pop()
                    else:
                        break
                hull.append((m, b, i))
            if not hull:
                continue
            x = table[j - 1][0]
            while first + 1 < len(hull) and hull[first + 1][0] * x + hull[first + 1][1] < hull[first][0] * x + hull[first][1]:
                first += 1
            m, b, i = hull[first]
            new[j], come[j] = m * x + b + x * rows[j] - tokens[j], i
        cost = new
        back.append(come)
    bounds, j = [], size
    for come in reversed(back):
        bounds.append(table[j - 1][0])
        j = come[j]
    return bounds[::-1]


def padding(histogram: list[tuple[int, int]], bounds: list[int]) -> int:
    return sum(n * (bounds[bisect_left(bounds, length)] - length) for length, n in histogram)


def pack(docs: DataFrame, length: Column | None = None, buckets: int = BUCKETS, budget: int = TOKEN_BUDGET, key: str = "doc_id") -> DataFrame:
    """(key, n_tokens, bucket_id, bucket_cap, batch_id, slot) for every row."""
    length = n_words(F.col("text")) if length is None else length
    # written, as three passes need the lengths and only one should read the texts
    sized = store(docs.select(key, length.alias("n_tokens"), F.monotonically_increasing_id().alias("__place")), "lengths")
    table = [(r["n_tokens"], r["n"]) for r in sized.groupBy("n_tokens").agg(F.count("*").alias("n")).collect()]
    bounds = best_boundaries(table, buckets)
    if not bounds:
        bounds = [0]
    digits = max(1, math.ceil(math.log(max(sum(n for _, n in table) / BLOCK_ROWS, 1), 16)))
    caps = F.array(*(F.lit(int(b)).cast("long") for b in bounds))
    bucket = F.size(F.filter(caps, lambda c: c < F.col("n_tokens"))) + 1
    order = F.md5(F.coalesce(F.col(key).cast("string"), F.col("__place").cast("string")))
    dealt = sized.withColumn("bucket_id", bucket).withColumn("__order", order).withColumn("__block", F.substring("__order", 1, digits))
    # ids of more rows than a block: fewer than one for each BLOCK_ROWS rows
    often = store(sized.where(F.col(key).isNotNull()).groupBy(key).agg(F.count("*").alias("n")).where(F.col("n") > BLOCK_ROWS).select(F.col(key).alias("__often"), F.ceil(F.col("n") / BLOCK_ROWS).cast("int").alias("__parts")), "frequent-ids")
    if not often.isEmpty():
        dealt = dealt.join(F.broadcast(often), F.col(key) == F.col("__often"), "left")
        own = F.concat_ws(":", "__order", F.pmod("__place", F.col("__parts")).cast("string"))
        dealt = dealt.withColumn("__block", F.when(F.col("__often").isNotNull(), own).otherwise(F.col("__block"))).drop("__often", "__parts")
    counts = dealt.groupBy("bucket_id", "__block").agg(F.count("*").alias("n"))
    offsets = counts.select("bucket_id", "__block", (F.sum("n").over(W.partitionBy("bucket_id").orderBy("__block").rowsBetween(W.unboundedPreceding, 0)) - F.col("n")).alias("__before"))
    inside = F.row_number().over(W.partitionBy("bucket_id", "__block").orderBy("__order", F.col(key), "__place"))
    numbered = dealt.withColumn("__n", inside).join(offsets, ["bucket_id", "__block"])
    place = F.col("__before") + F.col("__n") - 1
    cap = F.element_at(caps, F.col("bucket_id"))
    per_batch = F.greatest(F.floor(F.lit(budget) / F.greatest(cap, F.lit(1))), F.lit(1)).cast("long")
    return numbered.select(
        key, "n_tokens", F.col("bucket_id").cast("long").alias("bucket_id"), cap.alias("bucket_cap"),
        F.floor(place / per_batch).cast("long").alias("batch_id"), (place % per_batch).cast("long").alias("slot"),
    )
