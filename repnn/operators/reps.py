"""How many representatives, and which."""

from __future__ import annotations

import math
import warnings

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: representatives per root of the database size, and the multiple sizes are rounded up to
ROOT_FACTOR = 1024 / math.sqrt(100_000)
MULTIPLE = 16


def suggest_size(n: int, rule: str = "sqrt", c: float = ROOT_FACTOR, multiple: int = MULTIPLE) -> int:
    """Representatives for a database of ``n``: c * sqrt(n), times log n with
    ``rule="sqrt_log"``, rounded up to a multiple, at most n."""
    if n <= 0:
        return 0
    raw = c * math.sqrt(n) * (math.log(n) if rule == "sqrt_log" else 1.0)
    whole = math.ceil(raw - 1e-9)
    return min(n, -(-whole // multiple) * multiple)


def check_params(n: int, n_reps: int, list_size: int) -> tuple[int, int]:
    """Cap both at n; warn where lists can't cover the database even without overlap."""
    n_reps, list_size = min(n_reps, n), min(list_size, n)
    if n_reps * list_size <= n and n_reps < n:
        warnings.warn(f"{n_reps} lists of {list_size} can't cover {n} points", stacklevel=2)
    return n_reps, list_size


def sample_order(key: str = "id", seed: int = 42) -> Column:
    return F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string")))


def choose_reps(points: DataFrame, n_reps: int, seed: int = 42, n: int | None = None) -> DataFrame:
    """(rep_id, vec, ordinal): a uniform sample, the first by a seeded hash.

    With ``n`` given, a threshold on the hash lets few rows past the scan (so nothing is
    sorted as a whole) and the exact cut is made on these; too low a draw falls back.
    """
    rows = points.select("id", "vec", sample_order(seed=seed).alias("__h"))
    if n and n > 20 * n_reps:
        share = min(1.0, 1.5 * n_reps / n + 20 / n)
        near = rows.where(F.substring("__h", 1, 8) < f"{int(share * 0xFFFFFFFF):08x}")
        rows = near if near.count() >= n_reps else rows
    few = rows.orderBy("__h", "id").limit(n_reps)
    place = F.row_number().over(_by_hash())
    return few.withColumn("ordinal", place.cast("bigint") - 1).select(F.col("id").alias("rep_id"), "vec", "ordinal")


def _by_hash():
    from pyspark.sql import Window as W

    return W.orderBy("__h", "id")  # over n_reps rows only


def hash_sample(df: DataFrame, key: str, below: str, seed: str = "s") -> DataFrame:
    """Rows whose md5 of ``seed:key`` sorts below the hex prefix: the same rows each time."""
    return df.where(F.md5(F.concat(F.lit(f"{seed}:"), F.col(key).cast("string"))) < below)
