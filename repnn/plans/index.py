"""RepListIndex: build, search, save, load."""

from __future__ import annotations

import json
from dataclasses import dataclass, field, replace

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from repnn.functions.metrics import Metric, metric
from repnn.operators import brute, build, search
from repnn.operators.reps import check_params, choose_reps, suggest_size
from repnn.sources.points import validate_points
from repnn.sources.scratch import store, store_bucketed

#: lists carry their vectors while their bytes stay under this
INLINE_BYTES = 8 << 30
#: copies a vector has on average where lists are built of vectors instead of points
COPIES = 2
#: bytes of lists in a bucket, about
BUCKET_BYTES = 16 << 20


@dataclass
class RepListIndex:
    """Representatives (rep_id, vec), lists (rep_id, slot, point_id, dist), the points they
    name, and, while they are not too large, the lists packed with their vectors in one row
    each, in a table bucketed by rep_id. Where points are mostly copies, ``copied`` has the
    lists packed with each vector once."""

    reps: DataFrame
    lists: DataFrame
    points: DataFrame
    dist: Metric
    meta: dict = field(default_factory=dict)
    packed: DataFrame | None = None
    copied: DataFrame | None = None
    _shared: object = field(default=None, repr=False, compare=False)

    @classmethod
    def build(cls, points: DataFrame, dist: str | Metric = "l1", n_reps: int | None = None, s: int | None = None, seed: int = 42, method: str = "sort", rule: str = "sqrt", c: float | None = None, scope: str = "all", inline_vectors: bool | str = "auto", bad: str = "drop", **options) -> RepListIndex:
        """``method``: ``sort`` or ``range``; sizes default to the rule for n, s to n_reps.
        Representatives and lists are written to the shared folder, so that each search
        reads them. Rows that are no points take no part; ``bad="fail"`` refuses them."""
        dist = metric(dist)
        if bad == "fail":
            validate_points(points)
        points = brute.proper(points).select("id", "vec")
        lists_of_vectors = method == "range" and scope == "all" and inline_vectors and options.get("overflow", "truncate") == "truncate"
        kinds = [F.approx_count_distinct(F.xxhash64("vec"), 0.02).alias("kinds")] if lists_of_vectors else []
        size = points.agg(F.count("*").alias("n"), F.max(F.size("vec")).alias("d"), *kinds).first()
        n, d = size["n"], size["d"] or 0
        n_reps = n_reps or suggest_size(n, rule, **({} if c is None else {"c": c}))
        n_reps, s = check_params(n, n_reps, s or n_reps)
        inline = inline_vectors is True or inline_vectors == "auto" and n_reps * s * (d * 8 + 24) <= INLINE_BYTES
        buckets = max(points.sparkSession.sparkContext.defaultParallelism, n_reps * s * (d * 8 * inline + 24) // BUCKET_BYTES)
        reps = store(choose_reps(points, n_reps, seed, n), "reps")
        meta = {"metric": dist.name, "n": n, "d": d, "n_reps": n_reps, "s": s, "seed": seed, "rule": rule, "method": method, "passes": 0, "buckets": buckets}
        if lists_of_vectors and 0 < size["kinds"] * COPIES <= n and n_reps * s * size["kinds"] // n * (d * 8 + 32) <= INLINE_BYTES:
            own = {k: v for k, v in options.items() if k != "overflow"}
            meta["buckets"] = max(points.sparkSession.sparkContext.defaultParallelism, n_reps * s * size["kinds"] // n * (d * 8 + 32) // BUCKET_BYTES)
            copied, radii = build.build_distinct(points, build.distinct_points(points), reps, s, dist, meta["buckets"], **own)
            meta["passes"] = radii.passes
            return cls(reps, build.unpack_distinct(copied, points), points, dist, meta, copied=copied)
        if method == "range":
            packed, radii = build.build_packed(points, reps, s, dist, scope=scope, vectors=inline, **options)
            meta["passes"] = radii.passes
            packed = store_bucketed(packed, "lists", "rep_id", buckets)
            return cls(reps, build.unpack(packed), points, dist, meta, packed if inline else None)
        lists = build.build_by_sort(points, reps, s, dist, scope=scope, **options)
        if not inline:
            return cls(reps, store_bucketed(lists, "lists", "rep_id", buckets), points, dist, meta)
        return cls(reps, store(lists, "lists"), points, dist, meta).inlined()

    def inlined(self) -> RepListIndex:
        """The same with the lists packed beside their members' vectors."""
        if self.packed is not None:
            return self
        buckets = self.meta.get("buckets") or self.reps.sparkSession.sparkContext.defaultParallelism
        packed = store_bucketed(build.pack_lists(self.lists, self.points), "lists", "rep_id", buckets)
        return replace(self, packed=packed)

    def router(self):
        """The representatives as one broadcast tile, kept for all searches, or None where they
        take more than a tile."""
        if self._shared is None and 0 < self.meta["n_reps"] * (self.meta["d"] * 8 + 16) <= brute.TILE_BYTES:
            tile = self.reps.select(F.col("rep_id").alias("id"), "vec").toArrow()
            if tile.num_rows:
                self._shared = self.reps.sparkSession.sparkContext.broadcast(brute.sorted_block(tile, "id"))
        return self._shared

    def members(self, visited: DataFrame | None = None) -> DataFrame:
        """(rep_id, point_id, vec) of all lists or of those visited."""
        if self.packed is None:
            return search.list_vectors(self.lists, self.points, visited)
        packed = self.packed if visited is None else self.packed.join(visited, "rep_id", "left_semi")
        return build.unpack(packed, vectors=True).select("rep_id", "point_id", "vec")

    def search(self, q: DataFrame, probes: int = 1, exclude_self: bool = False, engine: str = "arrow") -> DataFrame:
        """(qid, point_id, dist): one list for each query, or the union of ``probes`` lists."""
        return self.search_knn(q, 1, probes, exclude_self, engine).drop("pos")

    def search_knn(self, q: DataFrame, k: int, probes: int = 1, exclude_self: bool = False, engine: str = "arrow") -> DataFrame:
        """(qid, pos, point_id, dist): the k nearest points found in the ``probes`` nearest
        lists. Where there may be fewer queries than lists, their routes are written, and
        only lists on them are read."""
        q = brute.proper(q, "qid").select("qid", "vec")
        routed = search.route_with_vectors(q, self.reps, self.dist, probes, engine, self.router())
        if engine == "expr":
            return search.best_of(search.scan_list(routed, self.members(), self.dist, k, exclude_self, "expr"), k, probes)
        if self.copied is not None and k == probes == 1 and not exclude_self:
            return self._search_copied(q)
        total, lists = probes * q.count(), self.packed if self.packed is not None else self.lists
        if total < self.meta["n_reps"]:
            routed = store(routed, "routes")
            lists = search.only_visited(lists, routed, total)
        if self.packed is not None:
            found = search.scan_packed(routed, lists, self.dist, k, exclude_self, total)
        else:
            found = search.scan_list(routed, search.list_vectors(lists, self.points), self.dist, k, exclude_self)
        if k == 1 and probes == 1:  # one row for each query already
            return found.select("qid", F.lit(1).alias("pos"), "point_id", "dist")
        return search.best_of(found, k, probes)

    def _search_copied(self, q: DataFrame) -> DataFrame:
        """One list for each query where points are mostly copies: a list offers each vector
        once, under its smallest id, and each query's vector asks once."""
        own = store(build.distinct_points(q, "qid").select("qid", "vec"), "asked")
        routed = store(search.route_with_vectors(own, self.reps, self.dist, shared=self.router()), "routes")
        found = search.scan_packed(routed, self.copied, self.dist, total=own.count(), before=1)
        answers = build.first_copies(q, "qid").join(found.withColumnRenamed("qid", "first"), "first")
        return answers.select("qid", F.lit(1).alias("pos"), "point_id", "dist")

    def search_one(self, vec: list[float], exclude: int | None = None) -> DataFrame:
        """(rep_id, point_id, dist) for one vector: the winner is found first, so that only
        its list is read (a filter on rep_id that the scan of the lists applies)."""
        held = self.reps.select(F.col("rep_id").alias("id"), "vec")
        top = brute.brute_nn_one(vec, held, self.dist).first()
        if top is None:
            return self.lists.select("rep_id", "point_id", "dist").limit(0)
        won = F.col("rep_id") == top["point_id"]
        own = search.list_vectors(self.lists.where(won), self.points) if self.packed is None else build.unpack(self.packed.where(won), vectors=True)
        near = brute.brute_nn_one(vec, own.select(F.col("point_id").alias("id"), "vec"), self.dist, exclude)
        return near.select(F.lit(top["point_id"]).cast("bigint").alias("rep_id"), "point_id", "dist")

    def grown(self, entered: DataFrame, arrived: DataFrame) -> RepListIndex:
        """The index with rows (rep_id, point_id, dist) of arrived points (id, vec) entered in
        its lists, as a stream collects them; lists grow past s until a rebuild."""
        points = self.points.select("id", "vec").union(arrived.select("id", "vec"))
        if self.packed is None:
            lists = self.lists.select("rep_id", "slot", "point_id", "dist").union(entered.select("rep_id", F.lit(None).cast("bigint"), "point_id", "dist"))
            slot = (F.row_number().over(W.partitionBy("rep_id").orderBy(F.col("slot").isNull(), "slot", "point_id")) - 1).cast("bigint")
            return replace(self, lists=store_bucketed(lists.withColumn("slot", slot), "lists", "rep_id", self.meta["buckets"]), points=points, copied=None)
        whole = build.gather(self.packed.union(build.pack_lists(entered, arrived)), None)
        packed = store_bucketed(whole, "lists", "rep_id", self.meta.get("buckets") or self.reps.sparkSession.sparkContext.defaultParallelism)
        return replace(self, lists=build.unpack(packed), points=points, packed=packed)

    def save(self, path: str, buckets: int = 64, table: str | None = None) -> None:
        """Write reps, lists (packed, if they are) and metadata under ``path``. With ``table``
        the lists become an external table bucketed by rep_id, whose side of the search needs
        no shuffle."""
        spark = self.reps.sparkSession
        self.reps.write.mode("overwrite").parquet(f"{path}/reps")
        lists = self.lists if self.packed is None else self.packed
        writer = lists.repartition(buckets, "rep_id").write.mode("overwrite").format("parquet")
        if table:
            writer.bucketBy(buckets, "rep_id").sortBy("rep_id").option("path", f"{path}/lists").saveAsTable(table)
        else:
            lists.repartition(buckets, "rep_id").sortWithinPartitions("rep_id").write.mode("overwrite").parquet(f"{path}/lists")
        self.points.write.mode("overwrite").parquet(f"{path}/points")
        meta = self.meta | {"buckets": buckets, "table": bool(table), "packed": self.packed is not None}
        spark.createDataFrame([(json.dumps(meta),)], "value string").coalesce(1).write.mode("overwrite").text(f"{path}/meta")


def load_index(spark: SparkSession, path: str, table: str | None = None, **metric_options) -> RepListIndex:
    """Read a saved index. ``table`` registers bucketed lists under that name again. Slots
    of lists that were saved packed count in the order of ids."""
    meta = json.loads(spark.read.text(f"{path}/meta").first()["value"])
    lists = spark.read.parquet(f"{path}/lists")
    if table and meta["table"]:
        spark.sql(f"CREATE TABLE IF NOT EXISTS {table} ({lists._jdf.schema().toDDL()}) USING parquet CLUSTERED BY (rep_id) SORTED BY (rep_id) INTO {meta['buckets']} BUCKETS LOCATION '{path}/lists'")
        lists = spark.table(table)
    name = meta["metric"]
    dist = metric("lp", p=float(name[1:])) if name not in ("l1", "l2", "linf") and name[:1] == "l" and name[1:].replace(".", "").isdigit() else metric(name, **metric_options)
    reps, points = spark.read.parquet(f"{path}/reps"), spark.read.parquet(f"{path}/points")
    if meta["packed"]:
        return RepListIndex(reps, build.unpack(lists), points, dist, meta, lists)
    return RepListIndex(reps, lists, points, dist, meta)


def build_nested(index: RepListIndex, n_sub: int, s_sub: int, seed: int = 43, levels: int = 2) -> DataFrame:
    """(rep_id, sub_id, slot, point_id, dist): every list split again by the same build, its
    own sample of ``n_sub`` members as second-level representatives. ``levels=1`` gives the
    lists as they are (sub_id = rep_id)."""
    if levels == 1:
        return index.lists.select("rep_id", F.col("rep_id").alias("sub_id"), "slot", "point_id", "dist")
    members = index.members()
    order = F.md5(F.concat(F.lit(f"{seed}:"), F.col("rep_id").cast("string"), F.lit(":"), F.col("point_id").cast("string")))
    place = F.row_number().over(W.partitionBy("rep_id").orderBy(order, "point_id"))
    subs = members.withColumn("__p", place).where(F.col("__p") <= n_sub).select("rep_id", F.col("point_id").alias("sub_id"), F.col("vec").alias("__q"))
    pairs = subs.join(members.withColumnRenamed("vec", "__x"), "rep_id").select("rep_id", "sub_id", "point_id", index.dist.column("__q", "__x").alias("dist"))
    slot = (F.row_number().over(W.partitionBy("rep_id", "sub_id").orderBy("dist", "point_id")) - 1).cast("bigint")
    return pairs.withColumn("slot", slot).where(F.col("slot") < s_sub).select("rep_id", "sub_id", "slot", "point_id", "dist")


def search_nested(q: DataFrame, index: RepListIndex, nested: DataFrame) -> DataFrame:
    """(qid, rep_id, sub_id, point_id, dist): down two levels of lists. A query is routed to a
    representative, from there to the nearest second-level representative of its list, and
    meets that one's list only."""
    q = brute.proper(q, "qid").select("qid", "vec")
    routed = search.route_with_vectors(q, index.reps, index.dist)
    vecs = index.points.select(F.col("id").alias("point_id"), "vec")
    subs = nested.select("rep_id", "sub_id").distinct().join(vecs.withColumnRenamed("point_id", "sub_id"), "sub_id").select("rep_id", F.col("sub_id").alias("point_id"), "vec")
    second = search.scan_list(routed, subs, index.dist).withColumnRenamed("point_id", "sub_id").drop("dist")
    asked = routed.join(second, "qid").select("qid", "vec", F.col("rep_id").alias("top"), "sub_id", F.xxhash64("rep_id", "sub_id").alias("rep_id"))
    members = nested.join(vecs, "point_id").select(F.xxhash64("rep_id", "sub_id").alias("rep_id"), "point_id", "vec")
    found = search.scan_list(asked, members, index.dist)
    return found.join(asked.select("qid", F.col("top").alias("rep_id"), "sub_id"), "qid").select("qid", "rep_id", "sub_id", "point_id", "dist")


def build_with_pivots(points: DataFrame, reps: DataFrame, s: int, dist: str | Metric = "l1", n_pivots: int | None = None, sample_share: float = 0.1, slack: float = 0.3) -> DataFrame:
    """Lists without comparing every representative with every point.

    Radii come from a hash sample of the database (with ``slack`` on top, at least to the
    sample's own s-th), and points sit in the cells of coarse pivots; a representative
    meets only cells its radius can reach (triangle inequality). Lists that turn out short
    are completed by the plain build, so results equal the sort-based build's.
    """
    dist = metric(dist)
    n_reps = reps.count()
    cells, packed = search.build_cells(points, choose_reps(points, n_pivots or max(4, int(n_reps**0.5)), seed=44), dist)
    members = search.cell_members(packed)
    sample = points.where(F.substring(F.md5(F.concat(F.lit("r:"), F.col("id").cast("string"))), 1, 6) < f"{int(sample_share * 0xFFFFFF):06x}")
    rough = build.radius_from_quantile(sample, reps, max(1, int(s * sample_share * (1 + slack)) + 1), dist)
    asked = build.as_queries(reps).join(rough.withColumnRenamed("rep_id", "qid"), "qid")
    far = brute.pairwise(asked.select("qid", "vec"), cells.select(F.col("rep_id").alias("id"), "vec"), dist).withColumnRenamed("id", "rep_id").withColumnRenamed("dist", "pivot_dist")
    reach = far.join(asked.select("qid", "radius", F.col("vec").alias("__q")), "qid").join(cells.select("rep_id", "reach"), "rep_id").where(F.col("pivot_dist") <= F.col("radius") + F.col("reach") + 1e-9)
    near = reach.join(members.withColumnRenamed("vec", "__x"), "rep_id").where(F.abs(F.col("far") - F.col("pivot_dist")) <= F.col("radius") + 1e-9)
    hits = near.select("qid", "point_id", "radius", dist.column("__q", "__x").alias("dist")).where(F.col("dist") <= F.col("radius"))
    slot = (F.row_number().over(W.partitionBy("qid").orderBy("dist", "point_id")) - 1).cast("bigint")
    lists = hits.withColumn("slot", slot).where(F.col("slot") < s).select(F.col("qid").alias("rep_id"), "slot", "point_id", "dist")
    full = lists.groupBy("rep_id").agg(F.count("*").alias("k")).where(F.col("k") >= s).select("rep_id")
    short = reps.join(full, "rep_id", "left_anti")
    return lists.join(full, "rep_id", "left_semi").unionByName(build.build_by_sort(points, short, s, dist))
