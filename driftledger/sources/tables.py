"""The given tables as the relations of the engine: notifications, versions, hosts, images."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

# Memory in MB, virtual CPUs and CPU reservation of the six hosts of the testbed.
SPECS = ((1024, 4, 0), (2048, 2, 684), (2048, 2, 684), (2048, 2, 1500), (3072, 4, 2300), (3072, 2, 0))
HOSTS6 = tuple((k, f"vm-{k}", f"g{k % 4}", *SPECS[k - 1]) for k in range(1, 7))
#: Time compression that turns the 30 days of ``events`` into 30 minutes.
COMPRESSION = 1440


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def micros(ts: Column) -> Column:
    """Epoch microseconds of a TIMESTAMP_NTZ, whatever the session's time zone."""
    return F.timestamp_diff("MICROSECOND", F.lit("1970-01-01 00:00:00").cast("timestamp_ntz"), ts)


def notifications(spark: SparkSession, sf_dir: str, factor: int = 1) -> DataFrame:
    """File-change notifications carried by ``events``: seq, vm, path, op, ts_us, bytes."""
    e = table(spark, sf_dir, "events")
    us = micros(F.col("ts"))
    start = 1704067200000000  # first midnight of the table
    op = (
        F.when(F.col("event_type") == "purchase", "create").when(F.col("event_type").isin("click", "view"), "modify")
        .when(F.col("event_type") == "signup", "meta").otherwise("delete")
    )
    return e.select(
        F.col("event_id").alias("seq"), (F.col("user_id") % 6 + 1).alias("vm"), F.get_json_object("props", "$.k").cast("long").alias("path"),
        op.alias("op"), (F.lit(start) + F.floor((us - start) / factor)).cast("long").alias("ts_us") if factor != 1 else us.alias("ts_us"),
        F.ceil(F.col("value") * 1024).cast("long").alias("bytes"),
    )


def versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """File versions carried by ``documents``: vm, path, seq, content, n_bytes."""
    d = table(spark, sf_dir, "documents")
    content = F.encode("text", "UTF-8")
    return d.select(
        F.substring("source", 4, 9).cast("long").alias("vm"), F.expr("doc_id div 20").alias("path"), F.col("doc_id").alias("seq"),
        content.alias("content"), F.octet_length("text").cast("long").alias("n_bytes"),
    )


def conversation_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Append-only growth carried by ``conversations``: version t of a path holds turns 0 to t."""
    from pyspark.sql import Window

    c = table(spark, sf_dir, "conversations")
    upto = Window.partitionBy("conv_id").orderBy("turn").rowsBetween(Window.unboundedPreceding, Window.currentRow)
    text = F.concat_ws("\n", F.collect_list("text").over(upto))
    return c.select(
        (F.col("conv_id") % 6 + 1).alias("vm"), F.col("conv_id").alias("path"), (F.col("conv_id") * 1000 + F.col("turn")).alias("seq"),
        F.encode(text, "UTF-8").alias("content"), F.octet_length(text).cast("long").alias("n_bytes"),
    )


def page_versions(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Web pages as files: the host of the url is the vm, by name."""
    p = table(spark, sf_dir, "pages")
    return p.select(
        F.regexp_extract("url", "://([^/?#]*)", 1).alias("vm"), F.col("url").alias("path"), F.col("page_id").alias("seq"),
        F.encode("html", "UTF-8").alias("content"), F.octet_length("html").cast("long").alias("n_bytes"),
    )


def hosts6(spark: SparkSession) -> DataFrame:
    return spark.createDataFrame(list(HOSTS6), "vm long, name string, image_id string, memory_mb int, vcpus int, cpu_reservation int")


def hosts_by_customer(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts with image, memory, processors and their reservation, a customer each: its nation, segment and balance set them."""
    return table(spark, sf_dir, "customer").select(
        F.col("c_custkey").alias("vm"), F.col("c_name").alias("name"), F.concat(F.lit("g"), (F.col("c_custkey") % 4).cast("string")).alias("image_id"),
        ((F.col("c_nationkey") % 3 + 1) * 1024).cast("int").alias("memory_mb"), F.when(F.col("c_mktsegment").isin("BUILDING", "MACHINERY"), 4).otherwise(2).alias("vcpus"),
        F.greatest(F.lit(0), F.floor("c_acctbal")).cast("int").alias("cpu_reservation"))


def hosts_by_supplier(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Hosts with site and zone: supplier, nation, region."""
    s, n, r = (table(spark, sf_dir, t) for t in ("supplier", "nation", "region"))
    return s.join(F.broadcast(n), s.s_nationkey == n.n_nationkey).join(F.broadcast(r), n.n_regionkey == r.r_regionkey).select(
        F.col("s_suppkey").alias("vm"), F.col("n_name").alias("site"), F.col("r_name").alias("zone"), F.concat(F.lit("g"), (F.col("s_suppkey") % 4).cast("string")).alias("image_id")
    )


def golden(versions_df: DataFrame) -> DataFrame:
    """Base images: the files of hosts 0 to 3 are the files of images g0 to g3."""
    return versions_df.where("vm < 4").select(F.concat(F.lit("g"), F.col("vm").cast("string")).alias("image_id"), "path", "content", "n_bytes")
