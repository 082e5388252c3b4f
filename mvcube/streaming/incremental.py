"""Incremental cube over an event stream: mergeable cell states, late data, sessions, micro-clusters."""

from __future__ import annotations

import uuid

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from mvcube.plans.store import persist, shared_path


def event_stream(spark: SparkSession, path: str, schema: str = "event_id long, ts timestamp_ntz, user_id long, event_type string, value double, props string") -> DataFrame:
    """Event files as a stream, with a zoned event time that watermarks accept."""
    return spark.readStream.schema(schema).parquet(path).withColumn("ts", F.col("ts").cast("timestamp"))


def deduplicated(events: DataFrame, delay: str = "1 hour") -> DataFrame:
    return events.withWatermark("ts", delay).dropDuplicatesWithinWatermark(["event_id"])


def windowed_ridsets(events: DataFrame, window: str = "1 day", delay: str | None = "1 hour", slide: str | None = None) -> DataFrame:
    """Per window and event type the user ids as bitmap chunks, with count and sum: all states merge by adding.

    ``delay`` None: the events carry a watermark already.
    """
    marked = events.withWatermark("ts", delay) if delay else events
    placed = marked.withColumn("bucket", F.bitmap_bucket_number("user_id")).withColumn("at", F.bitmap_bit_position("user_id"))
    got = placed.groupBy(F.window("ts", window, slide or window).alias("w"), "event_type", "bucket").agg(F.bitmap_construct_agg("at").alias("bm"), F.count(F.lit(1)).alias("events"), F.sum("value").alias("value_sum"))
    return got.select(F.col("w.start").alias("start"), "event_type", "bucket", "bm", "events", "value_sum")


def sessions(events: DataFrame, gap: str = "30 minutes", delay: str = "1 hour") -> DataFrame:
    got = events.withWatermark("ts", delay).groupBy(F.session_window("ts", gap).alias("w"), "user_id").agg(F.count(F.lit(1)).alias("events"))
    return got.select("user_id", F.col("w.start").alias("start"), F.col("w.end").alias("end"), "events")


class SessionStore:
    """Sessions of an event stream in the shared folder, as (user_id, start, last, events), batch by batch.

    A micro-batch's events and the sessions known so far are merged in one window pass, as intervals: an event that fills a gap
    joins the sessions around it, however late it comes.  Events of a user that are ``gap`` or more apart are in two sessions.
    No session is kept in an executor's or the driver's memory.  A batch that is delivered again starts from the same sessions.
    """

    def __init__(self, spark: SparkSession, gap: str, path: str | None = None):
        self.spark, self.gap, self.path = spark, gap, (path or shared_path(spark, "sessions")).rstrip("/")
        self.schema = "user_id long, start timestamp, last timestamp, events long"

    def _fs(self, path: str):  # noqa: ANN202
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def batches(self) -> list[int]:
        """Batches that were written to their end, also before a restart."""
        fs, p = self._fs(f"{self.path}/batch-*/_SUCCESS")
        return sorted(int(s.getPath().getParent().getName()[6:]) for s in fs.globStatus(p) or ())

    def read(self, before: int | None = None) -> DataFrame:
        known = [n for n in self.batches() if before is None or n < before]
        return self.spark.read.schema(self.schema).parquet(f"{self.path}/batch-{max(known):012d}") if known else self.spark.createDataFrame([], self.schema)

    def update(self, batch: DataFrame, batch_id: int) -> None:
        one = batch.select("user_id", F.col("ts").alias("start"), F.col("ts").alias("last"), F.lit(1).cast("long").alias("events"))
        known = [n for n in self.batches() if n < batch_id]
        persist(self.merged(one.unionByName(self.read(batch_id)) if known else one), f"{self.path}/batch-{batch_id:012d}")
        for old in known[:-1]:  # only the last batch can be delivered again
            fs, p = self._fs(f"{self.path}/batch-{old:012d}")
            fs.delete(p, True)

    def merged(self, parts: DataFrame) -> DataFrame:
        """Sessions are disjoint, so parts in order of their start are in order of their end, but for those that touch."""
        order = Window.partitionBy("user_id").orderBy("start")
        seen = F.max("last").over(order.rowsBetween(Window.unboundedPreceding, -1))
        opens = F.when(seen.isNotNull() & (F.col("start") < seen + F.expr(f"INTERVAL {self.gap}")), 0).otherwise(1)
        numbered = parts.withColumn("__opens", opens).withColumn("__s", F.sum("__opens").over(order.rowsBetween(Window.unboundedPreceding, 0)))
        return numbered.groupBy("user_id", "__s").agg(F.min("start").alias("start"), F.max("last").alias("last"), F.sum("events").alias("events")).drop("__s")

    def attach(self, stream: DataFrame, trigger: dict | None = None):  # noqa: ANN201
        return stream.writeStream.foreachBatch(lambda df, n: self.update(df, n)).trigger(**(trigger or {"availableNow": True})).option("checkpointLocation", f"{self.path}/progress").start()


class IncrementalCube:
    """Base cells (dims, bucket) of record-id chunks with counts and sums, and the facts behind them, batch by batch on disk.

    A batch is written as fragments of its own and counts once its marker exists: a batch id that is known changes nothing, also
    after a restart, and a batch that died before its marker is written again.  ``compact`` folds fragments into one.  Every other
    cuboid is rolled up on demand: counts by OR of the chunks; sums by adding cells and taking off, for facts in several cells of a
    target, what they were counted too often.  Only such facts' values are looked at, and none if no overlapping dimension goes.

    ``overlapping`` names the dimensions of which a fact may have several members (all, if not given).
    """

    def __init__(self, spark: SparkSession, dims: list[str], path: str | None = None, overlapping: list[str] | None = None):
        self.spark, self.dims, self.path = spark, dims, (path or shared_path(spark, "incremental")).rstrip("/")
        self.overlapping = dims if overlapping is None else overlapping

    def _fs(self, path: str):  # noqa: ANN202
        p = self.spark._jvm.org.apache.hadoop.fs.Path(path)
        return p.getFileSystem(self.spark._jsc.hadoopConfiguration()), p

    def committed(self) -> list[str]:
        """Names of the live fragments: batches, and folded ones in place of the batches they hold."""
        fs, p = self._fs(f"{self.path}/commits")
        names = sorted(s.getPath().getName() for s in fs.listStatus(p)) if fs.exists(p) else []
        gone = {b for n in names if n.startswith("folded-") for b in self._held(n)}
        return [n for n in names if n not in gone]

    def _held(self, folded: str) -> list[str]:
        return [r[0] for r in self.spark.read.schema("batch string").parquet(f"{self.path}/{folded}/batches").collect()]

    def known(self) -> set[str]:
        live = self.committed()
        return {*live, *(b for n in live if n.startswith("folded-") for b in self._held(n))}

    def _commit(self, name: str) -> None:
        fs, p = self._fs(f"{self.path}/commits/{name}")
        fs.create(p, True).close()

    def _read(self, part: str, names: list[str] | None = None) -> DataFrame:
        names = self.committed() if names is None else names
        return self.spark.read.parquet(*[f"{self.path}/{n}/{part}" for n in names])

    def update(self, batch: DataFrame, batch_id: int) -> None:
        """batch: dims, rid, value and, if a record can bring several values, ``fact`` to tell them apart."""
        name = f"batch-{batch_id:012d}"
        if name in self.known():
            return
        facts = (batch if "fact" in batch.columns else batch.withColumn("fact", F.col("rid"))).select(*self.dims, "rid", "fact", "value").dropDuplicates([*self.dims, "fact"])
        facts = persist(facts, f"{self.path}/{name}/facts")
        placed = facts.withColumn("bucket", F.bitmap_bucket_number("rid")).withColumn("at", F.bitmap_bit_position("rid"))
        fresh = placed.groupBy(*self.dims, "bucket").agg(F.bitmap_construct_agg("at").alias("bm"), F.count(F.lit(1)).alias("rows"), F.sum("value").alias("s1"), F.sum(F.col("value") * F.col("value")).alias("s2"))
        persist(fresh, f"{self.path}/{name}/base")
        self._commit(name)

    def _merged(self, keep: list[str], base: DataFrame) -> DataFrame:
        return base.groupBy(*keep, "bucket").agg(F.bitmap_or_agg("bm").alias("bm"), F.sum("rows").alias("rows"), F.sum("s1").alias("s1"), F.sum("s2").alias("s2"))

    def compact(self) -> None:
        """Folds the live fragments into one; a batch committed meanwhile stays a fragment of its own."""
        live, known = self.committed(), sorted(b for b in self.known() if b.startswith("batch-"))
        if len(live) < 2:
            return
        held = [b for b in known if b in live or any(b in self._held(n) for n in live if n.startswith("folded-"))]
        name = f"folded-{uuid.uuid4().hex}"
        persist(self._merged(self.dims, self._read("base", live)), f"{self.path}/{name}/base")
        persist(self._read("facts", live), f"{self.path}/{name}/facts")
        gone = sorted({*held, *(n for n in live if n.startswith("folded-"))})
        persist(self.spark.createDataFrame([(b,) for b in gone], "batch string"), f"{self.path}/{name}/batches")
        self._commit(name)

    def cuboid(self, keep: list[str]) -> DataFrame:
        """keep, n (distinct records), rows (distinct facts), value_sum."""
        chunks = self._merged(keep, self._read("base"))
        total = chunks.groupBy(*keep).agg(F.sum(F.bitmap_count("bm")).cast("long").alias("n"), F.sum("rows").alias("rows"), F.sum("s1").alias("s1"))
        if not any(d not in keep for d in self.overlapping):
            return total.select(*keep, "n", "rows", F.col("s1").alias("value_sum"))
        once = self._read("facts").groupBy(*keep, "fact").agg(F.count(F.lit(1)).alias("times"), F.min("value").alias("value")).where("times > 1")
        over = once.groupBy(*[F.col(k).alias(f"o_{k}") for k in keep]).agg(F.sum(F.col("times") - 1).alias("dn"), F.sum(F.col("value") * (F.col("times") - 1)).alias("d1"))
        both = total.join(over, [F.col(k).eqNullSafe(F.col(f"o_{k}")) for k in keep] if keep else F.lit(True), "left")
        return both.select(*keep, "n", (F.col("rows") - F.coalesce("dn", F.lit(0))).alias("rows"), (F.col("s1") - F.coalesce("d1", F.lit(0))).alias("value_sum"))

    def attach(self, stream: DataFrame, trigger: dict | None = None):  # noqa: ANN201
        """Starts a query that merges every micro-batch; progress and fragments live in one folder, so it goes on after a restart."""
        return stream.writeStream.foreachBatch(lambda df, n: self.update(df, n)).trigger(**(trigger or {"availableNow": True})).option("checkpointLocation", f"{self.path}/progress").start()


def micro_clusters(points: DataFrame, keys: list[str], cell: int) -> DataFrame:
    """Mergeable summaries of points on a coarse grid: count, linear sum and square sum per element."""
    coarse = points.withColumn("g", F.expr(f"transform(f, v -> v div {cell})"))
    long = coarse.select(*keys, "g", F.posexplode("f").alias("i", "x"))
    return long.groupBy(*keys, "g", "i").agg(F.count(F.lit(1)).alias("n"), F.sum("x").alias("ls"), F.sum(F.col("x") * F.col("x")).alias("ss"))
