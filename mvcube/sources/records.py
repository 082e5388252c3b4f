"""Record sets: tables joined into rows (rid, dimensions, overlapping tag sets, value) and their feature vectors."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

NONE = "(none)"
#: Brands of the feature histogram, in the order of its elements.
N_BRANDS = 25


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def read_records(spark: SparkSession, path: str, schema: str, kind: str = "parquet") -> DataFrame:
    """Records from Parquet, ORC, JSON or CSV (with a header) under a given schema; rows that do not fit it fail the read."""
    if kind not in ("parquet", "orc", "json", "csv"):
        raise ValueError(f"unknown kind {kind}")
    reader = spark.read.schema(schema)
    if kind in ("json", "csv"):
        reader = reader.option("mode", "FAILFAST")
    return (reader.option("header", True) if kind == "csv" else reader).format(kind).load(path)


def write_records(df: DataFrame, path: str, kind: str = "parquet", partition_by: list[str] = ()) -> None:
    writer = df.write.mode("overwrite").format(kind)
    writer = writer.option("header", True) if kind == "csv" else writer
    (writer.partitionBy(*partition_by) if partition_by else writer).save(path)


def order_parts(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Order lines with the attributes of their part."""
    lines = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_quantity", "l_extendedprice", "l_discount")
    parts = table(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand", F.split("p_name", " ")[0].alias("colour"))
    return lines.join(parts, lines.l_partkey == parts.p_partkey)


def order_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R1: a row per order with nine dimensions, two of them overlapping."""
    orders, customer, nation = (table(spark, sf_dir, n) for n in ("orders", "customer", "nation"))
    sets = order_parts(spark, sf_dir).groupBy("l_orderkey").agg(F.sort_array(F.collect_set("p_type")).alias("tags"), F.sort_array(F.collect_set("p_brand")).alias("brands"), F.sort_array(F.collect_set("colour")).alias("colours"))
    rows = orders.join(customer, orders.o_custkey == customer.c_custkey).join(nation, customer.c_nationkey == nation.n_nationkey).join(sets, orders.o_orderkey == sets.l_orderkey, "left")
    return rows.select(
        F.col("o_orderkey").alias("rid"), F.year("o_orderdate").alias("year"), F.month("o_orderdate").alias("month"), F.dayofmonth("o_orderdate").alias("day"),
        F.col("n_regionkey").alias("region"), F.col("n_nationkey").alias("nation"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), F.col("c_mktsegment").alias("segment"),
        F.least(F.lit(4), F.floor(F.col("o_totalprice") / 100000).cast("int")).alias("band"), "tags", "brands", "colours", F.col("o_totalprice").alias("value"),
    )


def order_type_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R1 by year, status and tag alone: a row per order and part type among its lines (null without one), without a list of them."""
    orders, customer, nation = (table(spark, sf_dir, n) for n in ("orders", "customer", "nation"))
    types = order_parts(spark, sf_dir).select("l_orderkey", F.col("p_type").alias("tag")).where("tag IS NOT NULL").repartition("l_orderkey").distinct()
    rows = orders.join(customer, orders.o_custkey == customer.c_custkey).join(nation, customer.c_nationkey == nation.n_nationkey).join(types, orders.o_orderkey == types.l_orderkey, "left")
    return rows.select(F.col("o_orderkey").alias("rid"), F.year("o_orderdate").alias("year"), F.col("o_orderstatus").alias("status"), "tag", F.col("o_totalprice").alias("value"))


def lean_order_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R1 with two or three members per single-valued dimension, for the clustering workloads."""
    flag = lambda c: c.cast("int").cast("string")
    return order_records(spark, sf_dir).select(
        "rid", flag(F.col("year") >= 1998).alias("year"), flag(F.col("region") >= 2).alias("region"), "status", flag(F.col("priority") <= "2-HIGH").alias("priority"),
        flag(F.col("segment") < "FURNITURE").alias("segment"), flag(F.col("value") >= 250000).alias("band"), flag(F.col("month") > 6).alias("month"), "tags", "colours", "value",
    )


LEAN_DIMS = ["year", "region", "status", "priority", "segment", "band", "month", "tag", "colour"]


def order_brand_qty(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R1 features: whole quantities by brand (25 integers); orders without lines get zeros.

    An order's lines meet in one task, where a sum for each brand is taken: lines lie in any order, so sums before that save nothing.
    """
    brands = table(spark, sf_dir, "part").select("p_brand").distinct().agg(F.sort_array(F.collect_set("p_brand")).alias("names"))
    lines = order_parts(spark, sf_dir).select("l_orderkey", "l_quantity", "p_brand").join(F.broadcast(brands))
    placed = lines.select("l_orderkey", "l_quantity", F.array_position("names", F.col("p_brand")).cast("int").alias("place")).repartition("l_orderkey")
    sums = [F.coalesce(F.sum(F.when(F.col("place") == i + 1, F.col("l_quantity"))).cast("long"), F.lit(0).cast("long")) for i in range(brand_count(spark, sf_dir))]
    zeros = F.array(*[F.lit(0).cast("long") for _ in sums]).cast("array<bigint>")
    per = placed.groupBy("l_orderkey").agg(F.array(*sums).cast("array<bigint>").alias("f"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("rid"))
    return orders.join(per, orders.rid == per.l_orderkey, "left").select("rid", F.coalesce("f", zeros).alias("f"))


def brand_count(spark: SparkSession, sf_dir: str) -> int:
    """Elements of ``order_brand_qty``: one column of the part table tells."""
    return table(spark, sf_dir, "part").agg(F.count_distinct("p_brand")).first()[0]


def order_brand75(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R1 features: quantity, price and discount sums by brand (75 numbers, unscaled)."""
    brands = table(spark, sf_dir, "part").select("p_brand").distinct().agg(F.sort_array(F.collect_set("p_brand")).alias("names"))
    sums = order_parts(spark, sf_dir).groupBy("l_orderkey", "p_brand").agg(F.array(F.sum("l_quantity"), F.sum(F.col("l_extendedprice") / 1000), F.sum(F.col("l_discount") * 100)).alias("v"))
    per = sums.groupBy("l_orderkey").agg(F.map_from_entries(F.collect_list(F.struct("p_brand", "v"))).alias("m"))
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("rid"))
    rows = orders.join(per, orders.rid == per.l_orderkey, "left").join(F.broadcast(brands))
    return rows.select("rid", F.expr("flatten(transform(names, b -> coalesce(m[b], array(0d, 0d, 0d))))").alias("x"))


def doc_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R2: a row per document; tags are the languages' frequent words it holds, major its three most frequent letters."""
    docs = table(spark, sf_dir, "documents")
    labels = table(spark, sf_dir, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"), F.max("toxic").alias("toxic"))
    letters = F.expr("slice(array_sort(transform(sequence(97, 122), c -> struct(-(length(text) - length(replace(lower(text), chr(c), ''))) as n, chr(c) as c))), 1, 3).c")
    return docs.join(labels, "doc_id", "left").select(
        F.col("doc_id").alias("rid"), "lang", "source", F.least(F.lit(4), F.floor(F.col("n_chars") / 1000).cast("int")).alias("length_band"),
        F.coalesce(F.col("quality").cast("string"), F.lit(NONE)).alias("quality"), F.coalesce(F.col("toxic").cast("string"), F.lit(NONE)).alias("toxic"),
        F.expr("filter(array('the', 'of', 'de', 'la', 'und', 'der', 'que', 'les'), w -> rlike(lower(text), concat('(^|[^a-z])', w, '([^a-z]|$)')))").alias("tags"), letters.alias("major"), F.col("n_chars").cast("double").alias("value"),
    )


def doc_chars(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R2 features: shares of 26 letters and 26 other marks, in thousandths of the text."""
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").alias("rid"), F.lower("text").alias("t"), F.greatest(F.length("text"), F.lit(1)).alias("n"))
    marks = "0123456789.,;:!?'-$%&#@/()"
    counted = [F.round((F.length("t") - F.length(F.replace("t", F.lit(c)))) * 1000 / F.col("n")).cast("long") for c in [*map(chr, range(97, 123)), *marks]]
    return docs.select("rid", F.array(*counted).alias("f"))


def userday_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R3: a row per user and day; tags are the day's event types."""
    events = table(spark, sf_dir, "events").withColumn("day", F.to_date("ts"))
    return events.groupBy((F.col("user_id") * 100_000 + F.unix_date("day")).alias("rid"), "user_id", "day").agg(F.sort_array(F.collect_set("event_type")).alias("tags"), F.avg("value").alias("value"))


def page_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R4: a row per page; the host's suffix above the host, tags are the element names used."""
    pages = table(spark, sf_dir, "pages")
    host = F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1)
    tags = F.sort_array(F.array_distinct(F.expr(r"regexp_extract_all(lower(html), '<([a-z0-9]+)', 1)")))
    return pages.select(F.col("page_id").alias("rid"), host.alias("host"), F.regexp_extract(host, r"([^.]+)$", 1).alias("suffix"), tags.alias("tags"), F.length("html").cast("double").alias("value"))


def conversation_records(spark: SparkSession, sf_dir: str) -> DataFrame:
    """R5: a row per conversation; tags are its roles."""
    return table(spark, sf_dir, "conversations").groupBy(F.col("conv_id").alias("rid")).agg(F.count(F.lit(1)).alias("turns"), F.sort_array(F.collect_set("role")).alias("tags"), F.sum(F.length("text")).cast("double").alias("value"))


def example_records(spark: SparkSession) -> DataFrame:
    """R0: the five-record worked example (values and points are test inputs)."""
    rows = [(1, "2007-09-10", ["sunset"], 10.0, [0, 0]), (2, "2007-02-05", ["girl"], 20.0, [8, 0]), (3, "2007-04-08", ["girl", "sunset"], 30.0, [2, 0]), (4, "2008-06-15", ["sunset"], 40.0, [0, 6]), (5, "2008-10-01", ["sunset"], 50.0, [0, 8])]
    return spark.createDataFrame(rows, "rid long, date string, tags array<string>, value double, f array<long>").withColumn("year", F.year(F.to_date("date")))
