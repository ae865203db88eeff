"""WARC archives and an index merged from sorted runs.

Writing: each task writes one archive (a gzip member per record) and a run of index
entries sorted by URL key, timestamp and page. Among records of equal payload the one with
the largest page_id is the response; the others are revisits that name it.

Index merge: an external merge of run files in the shared folder. While there are more
than ``FAN_IN`` runs, tasks merge groups of them into longer ones. The last pass cuts the
runs at common splitters into ranges of URL key, timestamp and page; each range is merged
by one task, which seeks to its first block in each run and holds one block of each at a
time. Runs are sorted once, when written; from there on a loser tree reads them in order.
The ranges in order are one globally ordered capture history (``range_no``, ``place``). An
exact URL key may hold any share of the captures: the splitters include the timestamp and
page, so it is still spread.

Archives and runs go to the folder given, by default under ``spark.checkpoint.dir``,
through pyarrow's file systems, never to a task's own disk. A retried task writes other
files; the stored tables name the files of the attempt that counted.

Null html is an empty payload, null url an empty target. Page ids should be unique: rows
that repeat an id and payload are written and returned one by one. A null id is archived
under the record id ``urn:page:null`` at the start of time; it ranks below every id, so it
revisits a page of equal payload that has one, and is a response where none has.
"""

from __future__ import annotations

import base64
import hashlib
import uuid
import zlib
from bisect import bisect_left
from collections.abc import Callable, Iterator
from datetime import datetime, timedelta, timezone

import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from repnn.llm.common import in_slices, scratch_dir, store

EPOCH = datetime(2024, 1, 1, tzinfo=timezone.utc)
INDEX = "url_key string, ts string, page_id bigint, record_type string, refers_to bigint, digest string, file string, offset bigint, length bigint"
FIELDS = [x.split()[0] for x in INDEX.split(", ")]
#: entries of a run as first written, and of a block of it
RUN_ENTRIES, RUN_BLOCK = 50_000, 2048
#: runs that one task merges; a block of each is in memory
FAN_IN = 64
#: captures that a task of the last pass merges, about, and keys that splitters are chosen from
RANGE_ENTRIES, SPLIT_KEYS = 200_000, 20_000
#: copies of a payload beyond which its group is broadcast; at most MOST_HOT such groups
HOT_COPIES, MOST_HOT = 10_000, 100_000


def open_store(uri: str):
    """(file system, path) for a folder URI; plain paths are local ones."""
    from pyarrow import fs

    return fs.FileSystem.from_uri(uri if "://" in uri else uri.removeprefix("file:"))


def base32_sha1(data: bytes) -> str:
    return base64.b32encode(hashlib.sha1(data).digest()).decode()


def url_key(url: str | None) -> str:
    """Host labels in reverse, then path and query, lower case, as capture indexes sort them."""
    rest = (url or "").partition("://")[2] or (url or "")
    rest = rest.partition("#")[0]
    cut = min((i for i in (rest.find("/"), rest.find("?")) if i >= 0), default=len(rest))
    host, path = rest[:cut].rpartition("@")[2].partition(":")[0], rest[cut:] or "/"
    return f"{','.join(reversed(host.lower().split('.')))}){path.lower()}"


def capture_time(page_id: int | None) -> datetime:
    """The tables hold no fetch time: page n was fetched n seconds after a fixed start."""
    return EPOCH + timedelta(seconds=int(page_id or 0) % (10 * 365 * 86400))


def make_record(page_id: int | None, url: str | None, payload: bytes, digest: str, refers_to: int | None) -> bytes:
    """One gzip member with a response or (``refers_to``) a revisit record."""
    when = capture_time(page_id).strftime("%Y-%m-%dT%H:%M:%SZ")
    http = f"HTTP/1.1 200 OK\r\nContent-Type: text/html; charset=utf-8\r\nContent-Length: {len(payload)}\r\n\r\n".encode()
    block = http + (b"" if refers_to is not None else payload)
    head = [
        "WARC/1.1",
        f"WARC-Type: {'response' if refers_to is None else 'revisit'}",
        f"WARC-Record-ID: <urn:page:{'null' if page_id is None else page_id}>",
        f"WARC-Date: {when}",
        f"WARC-Target-URI: {(url or '').replace(chr(13), '%0D').replace(chr(10), '%0A')}",
        f"WARC-Payload-Digest: sha1:{digest}",
        "Content-Type: application/http; msgtype=response",
        f"Content-Length: {len(block)}",
    ]
    if refers_to is not None:
        head += ["WARC-Profile: http://netpreserve.org/warc/1.1/revisit/identical-payload-digest", f"WARC-Refers-To: <urn:page:{refers_to}>"]
    body = ("\r\n".join(head) + "\r\n\r\n").encode("utf-8", "surrogatepass") + block + b"\r\n\r\n"
    squeeze = zlib.compressobj(3, zlib.DEFLATED, 31)
    return squeeze.compress(body) + squeeze.flush()


def read_record(member: bytes) -> dict:
    """Fields of one gzip member: type, page_id, refers_to, digest, payload (None for a
    revisit) and payload_bytes."""
    raw = zlib.decompress(member, 31)
    head, _, rest = raw.partition(b"\r\n\r\n")
    fields = dict(line.split(": ", 1) for line in head.decode("utf-8", "surrogatepass").split("\r\n")[1:])
    block = rest[: int(fields["Content-Length"])]
    http, _, payload = block.partition(b"\r\n\r\n")
    size = next(int(x.split(b":")[1]) for x in http.split(b"\r\n") if x.lower().startswith(b"content-length"))
    page = lambda name: None if (i := fields[name][len("<urn:page:") : -1]) == "null" else int(i)
    revisit = fields["WARC-Type"] == "revisit"
    return {
        "record_type": fields["WARC-Type"],
        "page_id": page("WARC-Record-ID"),
        "refers_to": page("WARC-Refers-To") if revisit else None,
        "digest": fields["WARC-Payload-Digest"].removeprefix("sha1:"),
        "payload": None if revisit else payload,
        "payload_bytes": size,
    }


def loser_tree_merge(runs: list[Iterator], key: Callable) -> Iterator:
    """Merge sorted iterators. Inner nodes hold the loser of their match and the winner
    sits on top, so each item costs one comparison per level. Only the k heads are held."""
    k = len(runs)
    if not k:
        return
    end = object()
    heads = [next(r, end) for r in runs]
    before = lambda a, b: heads[b] is end or heads[a] is not end and (key(heads[a]), a) < (key(heads[b]), b)
    losers = [-1] * k

    def settle(leaf: int) -> int:
        winner, node = leaf, (leaf + k) // 2
        while node:
            if losers[node] < 0:  # the first to come waits for its rival
                losers[node] = winner
                return -1
            if before(losers[node], winner):
                winner, losers[node] = losers[node], winner
            node //= 2
        return winner

    top = 0 if k == 1 else -1
    for leaf in range(k if k > 1 else 0):
        top = max(top, settle(leaf))
    while heads[top] is not end:
        yield heads[top]
        heads[top] = next(runs[top], end)
        top = settle(top) if k > 1 else top


def payload_types(pages: DataFrame) -> DataFrame:
    """``pages`` (page_id, url, html) with refers_to: null for responses.

    Digests are counted with a combine before the shuffle. Groups of very many copies, of
    which there are at most MOST_HOT, are joined by broadcast, so that no task gets them;
    the rest by digest.
    """
    body = F.coalesce(F.col("html"), F.lit(""))
    hashed = pages.select("page_id", "url", "html", F.sha1(body).alias("__sha"))
    groups = store(hashed.groupBy("__sha").agg(F.max("page_id").alias("__last"), F.count("*").alias("__n")).where("__n > 1"), "repeated-payloads")
    most = max(HOT_COPIES, (groups.agg(F.sum("__n")).first()[0] or 0) // MOST_HOT)
    hot = F.broadcast(groups.where(F.col("__n") > most).select("__sha", F.col("__last").alias("__hot"), F.lit(True).alias("__many")))
    cold = groups.where(F.col("__n") <= most).select("__sha", "__last")
    older = F.col("page_id").isNull() | (F.col("page_id") < F.col("__last"))
    known = hashed.select("page_id", "__sha").join(hot, "__sha", "left_anti").join(cold, "__sha").where(older).distinct()
    known = store(known.select(F.col("page_id").alias("__id"), F.col("__sha").alias("__known"), "__last"), "revisits")
    joined = hashed.join(hot, "__sha", "left").join(known, F.col("page_id").eqNullSafe(F.col("__id")) & (F.col("__sha") == F.col("__known")), "left")
    last = F.when(F.col("__many"), F.when(F.col("page_id").isNull() | (F.col("page_id") < F.col("__hot")), F.col("__hot"))).otherwise(F.col("__last"))
    return joined.select("page_id", "url", "html", last.alias("refers_to"))


def entry_order(entry: tuple) -> tuple:
    return entry[0], entry[1], -1 << 63 if entry[2] is None else entry[2]


def _batch(entries: list[tuple]) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*entries, strict=True), KINDS, strict=True)], FIELDS)


def _write_run(target, path: str, name: str, entries: Iterator[tuple]) -> int:
    """Write sorted entries as blocks, and their first keys beside them; how many."""
    total, block, firsts = 0, [], []
    schema = pa.schema(zip(FIELDS, KINDS, strict=True))
    with target.open_output_stream(f"{path}/{name}") as out, pa.ipc.new_file(out, schema) as file:
        for entry in entries:
            block.append(entry)
            if len(block) == RUN_BLOCK:
                firsts.append(block[0][:3])
                total += len(block)
                file.write_batch(_batch(block))
                block = []
        if block:
            firsts.append(block[0][:3])
            total += len(block)
            file.write_batch(_batch(block))
    keys = pa.table([pa.array(c, t) for c, t in zip(zip(*firsts, strict=True), KINDS[:3], strict=True)], FIELDS[:3])
    with target.open_output_stream(f"{path}/{name}.keys") as out, pa.ipc.new_file(out, keys.schema) as file:
        file.write_table(keys)
    return total


def _rows(batch: pa.RecordBatch) -> Iterator[tuple]:
    return zip(*map(in_slices, batch.columns), strict=True)


def _read_keys(source, path: str, name: str) -> list[tuple]:
    with source.open_input_file(f"{path}/{name}.keys") as file:
        return list(zip(*(c.to_pylist() for c in pa.ipc.open_file(file).read_all().columns), strict=True))


def _read_run(source, path: str, name: str, low: tuple | None = None, high: tuple | None = None) -> Iterator[tuple]:
    """Entries of a run from ``low`` up to ``high``, block by block."""
    keys = [entry_order(k) for k in _read_keys(source, path, name)]
    first = max(bisect_left(keys, low) - 1, 0) if low is not None else 0
    with source.open_input_file(f"{path}/{name}") as file:
        run = pa.ipc.open_file(file)
        for i in range(first, run.num_record_batches):
            if high is not None and keys[i] >= high:
                return
            for entry in _rows(run.get_batch(i)):
                at = entry_order(entry)
                if high is not None and at >= high:
                    return
                if low is None or at >= low:
                    yield entry


RUNS = "run string, entries bigint"


def write_archives(pages: DataFrame, folder: str) -> DataFrame:
    """Write ``payload_types`` rows as archives and sorted index runs; returns the list of
    the runs (run, entries), a row for each RUN_ENTRIES captures."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        target, path = open_store(folder)
        context = TaskContext.get()
        name = f"part-{context.partitionId():06d}-{context.taskAttemptId()}-{uuid.uuid4().hex[:8]}"
        entries: list[tuple] = []
        made: list[tuple[str, int]] = []
        out = None
        at = 0

        def flush() -> None:
            entries.sort(key=entry_order)  # a locally sorted run
            own = f"{name}-{len(made)}.run"
            made.append((own, _write_run(target, path, own, iter(entries))))
            entries.clear()

        try:
            for batch in batches:
                for page_id, url, html, refers in _rows(batch):
                    if out is None:
                        out = target.open_output_stream(f"{path}/{name}.warc.gz", compression=None)
                    payload = (html or "").encode("utf-8", "surrogatepass")
                    digest = base32_sha1(payload)
                    record = make_record(page_id, url, payload, digest, refers)
                    out.write(record)
                    when = capture_time(page_id).strftime("%Y%m%d%H%M%S")
                    entries.append((url_key(url), when, page_id, "response" if refers is None else "revisit", refers, digest, f"{name}.warc.gz", at, len(record)))
                    at += len(record)
                    if len(entries) >= RUN_ENTRIES:
                        flush()
        finally:
            if out is not None:
                out.close()
        if entries:
            flush()
        yield pa.RecordBatch.from_arrays([pa.array([r for r, _ in made], pa.string()), pa.array([n for _, n in made], pa.int64())], ["run", "entries"])

    target, path = open_store(folder)
    target.create_dir(path, recursive=True)
    return store(pages.select("page_id", "url", "html", "refers_to").mapInArrow(run, RUNS), "index-runs")


KINDS = [{"string": pa.string(), "bigint": pa.int64()}[x.split()[1]] for x in INDEX.split(", ")]


def merge_runs(spark: SparkSession, names: list[str], folder: str) -> list[tuple[str, int]]:
    """One pass: groups of FAN_IN runs merged into one run each."""
    groups = [names[i : i + FAN_IN] for i in range(0, len(names), FAN_IN)]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        target, path = open_store(folder)
        for batch in batches:
            for runs in batch.column(1).to_pylist():
                own = f"merged-{uuid.uuid4().hex}.run"
                n = _write_run(target, path, own, loser_tree_merge([_read_run(target, path, r) for r in runs], entry_order))
                yield pa.RecordBatch.from_arrays([pa.array([own]), pa.array([n], pa.int64())], ["run", "entries"])

    table = spark.createDataFrame(list(enumerate(groups)), "id bigint, runs array<string>").repartition(len(groups), "id")
    return [tuple(r) for r in store(table.mapInArrow(run, RUNS), "merged-runs").collect()]


def splitters(spark: SparkSession, names: list[str], folder: str, ranges: int) -> list[tuple]:
    """At most ``ranges - 1`` keys that cut the runs into ranges of about equal size: quantiles
    of the first keys of blocks, of at most SPLIT_KEYS of them. They decide sizes only."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        source, path = open_store(folder)
        for batch in batches:
            for name in batch.column(0).to_pylist():
                keys = _read_keys(source, path, name)
                keys = keys[:: max(1, len(keys) * len(names) // SPLIT_KEYS)]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*keys, strict=True), KINDS[:3], strict=True)], FIELDS[:3])

    table = spark.createDataFrame([(n,) for n in names], "run string").repartition(min(len(names), FAN_IN), "run")
    keys = sorted(entry_order(tuple(r)) for r in table.mapInArrow(run, ", ".join(INDEX.split(", ")[:3])).collect())
    return sorted({keys[len(keys) * i // ranges] for i in range(1, ranges)})


def merge_index(runs: DataFrame, folder: str, ranges: int | None = None) -> DataFrame:
    """The runs as one capture history, in the order of (range_no, place). The driver holds
    the names of runs, one for each RUN_ENTRIES captures, and the splitters."""
    spark = runs.sparkSession
    listed = sorted(tuple(r) for r in runs.collect())
    schema = f"range_no bigint, place bigint, {INDEX}"
    if not listed:
        return spark.createDataFrame([], schema)
    total = sum(n for _, n in listed)
    names = [r for r, _ in listed]
    while len(names) > FAN_IN:
        names = [r for r, _ in merge_runs(spark, names, folder)]
    wanted = ranges or max(-(-total // RANGE_ENTRIES), min(4 * spark.sparkContext.defaultParallelism, -(-total // RUN_BLOCK)))
    cuts = splitters(spark, names, folder, wanted) if wanted > 1 else []

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        source, path = open_store(folder)

        def out(number: int, place: int, held: list[tuple]) -> pa.RecordBatch:
            body = _batch(held)
            own = [pa.array([number] * len(held), pa.int64()), pa.array(range(place, place + len(held)), pa.int64())]
            return pa.RecordBatch.from_arrays([*own, *body.columns], ["range_no", "place", *FIELDS])

        for batch in batches:
            for number in batch.column(0).to_pylist():
                low, high = cuts[number - 1] if number else None, cuts[number] if number < len(cuts) else None
                held, place = [], 0
                for entry in loser_tree_merge([_read_run(source, path, n, low, high) for n in names], entry_order):
                    held.append(entry)
                    if len(held) == RUN_BLOCK:
                        yield out(number, place, held)
                        held, place = [], place + len(held)
                if held:
                    yield out(number, place, held)

    return spark.range(0, len(cuts) + 1, 1, len(cuts) + 1).mapInArrow(run, schema)


def read_archives(index: DataFrame, folder: str) -> DataFrame:
    """Read each indexed record back: page_id, payload_bytes, payload_digest, record_type,
    refers_to and valid (a response whose payload has the digest it states)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        source, path = open_store(folder)
        name, file = None, None
        for batch in batches:
            got = []
            for file_name, offset, length in zip(*(c.to_pylist() for c in batch.columns), strict=True):
                if file_name != name:
                    if file is not None:
                        file.close()
                    name, file = file_name, source.open_input_file(f"{path}/{file_name}")
                r = read_record(file.read_at(length, offset))
                true = r["digest"] if r["payload"] is None else base32_sha1(r["payload"])
                size = r["payload_bytes"] if r["payload"] is None else len(r["payload"])
                got.append((r["page_id"], size, true, r["record_type"], r["refers_to"], true == r["digest"] and size == r["payload_bytes"]))
            if got:
                types = [pa.int64(), pa.int64(), pa.string(), pa.string(), pa.int64(), pa.bool_()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(zip(*got, strict=True), types, strict=True)], ["page_id", "payload_bytes", "payload_digest", "record_type", "refers_to", "valid"])
        if file is not None:
            file.close()

    # file by file, split by offset so that one large archive is read by many tasks
    dealt = index.select("file", "offset", "length").repartition(F.col("file"), (F.col("offset") / (32 << 20)).cast("int")).sortWithinPartitions("file", "offset")
    return dealt.mapInArrow(run, "page_id bigint, payload_bytes bigint, payload_digest string, record_type string, refers_to bigint, valid boolean")


def archive_pages(pages: DataFrame, folder: str | None = None) -> tuple[DataFrame, DataFrame]:
    """Write archives, merge their index, read the archives back: (history, records)."""
    folder = folder or f"{scratch_dir(pages.sparkSession)}/warc-{uuid.uuid4().hex[:12]}"
    runs = write_archives(payload_types(pages), folder)
    history = store(merge_index(runs, folder), "capture-history")
    return history, read_archives(history, folder)


def base32_sql(hex_digest: str) -> str:
    """DuckDB text that spells 40 hexadecimal digits in base 32: five digits are 20 bits,
    which are four letters."""
    alphabet = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
    letters = " || ".join(f"substr('{alphabet}', 1 + (g >> {s}) % 32, 1)" for s in (15, 10, 5, 0))
    groups = f"list_transform(range(8), lambda i: ('0x' || substr({hex_digest}, 1 + 5 * i, 5))::bigint::integer)"
    return f"array_to_string(list_transform({groups}, lambda g: {letters}), '')"

