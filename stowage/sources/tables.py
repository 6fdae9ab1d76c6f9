"""The given tables as the study's data: recipes, chunk metadata, reports, files."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stowage.plans.rules import plan_bytes

#: Bytes of one unit of p_size, so that chunks average about 8 KB.
UNIT = 320
LINE_ORDER = [
    "l_linenumber", "l_partkey", "l_suppkey", "l_quantity", "l_extendedprice", "l_discount", "l_tax", "l_returnflag", "l_linestatus", "l_shipdate",
]
#: The part of LINE_ORDER that fixes the sequence of a file's sizes and fingerprints.
LINE_KEYS = LINE_ORDER[:2]
#: Largest estimate, from compressed files, of the parts' keys and sizes to broadcast: about two million rows.
PART_BYTES = 4 << 20


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def recipe_lines(spark: SparkSession, sf_dir: str, key: str = "part") -> DataFrame:
    """RECIPE rows of order lines: one reference a line, fingerprints on the part or on (part, supplier)."""
    line = table(spark, sf_dir, "lineitem")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"), "o_custkey", "o_orderdate")
    name = F.col("l_partkey").cast("string")
    if key == "part_supp":
        name = F.concat_ws("-", "l_partkey", "l_suppkey")
    of_file = Window.partitionBy("file_id").orderBy(*LINE_ORDER)
    rows = line.join(part, "l_partkey").join(orders, "l_orderkey").withColumn("file_id", F.col("l_orderkey")).withColumn("size", (F.col("p_size") * UNIT).cast("int"))
    return rows.select(
        F.lit("database").alias("dataset"), F.col("o_custkey").alias("system_id"), "file_id",
        (F.row_number().over(of_file) - 1).cast("long").alias("pos"),
        (F.sum("size").over(of_file.rowsBetween(Window.unboundedPreceding, 0)) - F.col("size")).alias("offset"),
        F.sha1(name).alias("fp"), "size", F.col("o_orderdate").alias("mtime"), F.col("l_suppkey").alias("supplier_id"),
    )


def line_chunks(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The chunks of ``recipe_lines`` without positions, for readers that put a file's lines in LINE_KEYS order themselves.

    Lines that agree in number and part have one size and one fingerprint, so their order among
    each other changes no file, and the shuffle by file needs no more columns.
    """
    line = table(spark, sf_dir, "lineitem").select("l_orderkey", "l_linenumber", "l_partkey")
    part = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("l_partkey"), "p_size")
    orders = table(spark, sf_dir, "orders").select(F.col("o_orderkey").alias("l_orderkey"))
    rows = line.join(F.broadcast(part) if plan_bytes(part) <= PART_BYTES else part, "l_partkey").join(orders, "l_orderkey")
    return rows.select(F.lit("database").alias("dataset"), F.col("l_orderkey").alias("file_id"), *LINE_KEYS, (F.col("p_size") * UNIT).cast("int").alias("size"), F.sha1(F.col("l_partkey").cast("string")).alias("fp"))


def chunks_part(spark: SparkSession, sf_dir: str) -> DataFrame:
    """CHUNK metadata of parts, with an arbitrary snapshot layout."""
    return table(spark, sf_dir, "part").select(
        F.sha1(F.col("p_partkey").cast("string")).alias("fp"), (F.col("p_size") * UNIT).cast("int").alias("size"), F.col("p_type").alias("type"),
        F.floor(F.col("p_partkey") / 512).alias("container_id"), F.floor(F.col("p_partkey") / 16).alias("region_id"),
    )


def reports(spark: SparkSession, sf_dir: str) -> DataFrame:
    """REPORT rows: KB written, read, replicated and freed per system and day."""
    kb = F.round(F.col("value") * 1024).cast("long")
    of = lambda *kinds: F.coalesce(F.sum(F.when(F.col("event_type").isin(*kinds), kb)), F.lit(0)).alias
    return table(spark, sf_dir, "events").groupBy(F.pmod("user_id", F.lit(100)).alias("system_id"), F.to_date("ts").alias("day")).agg(
        of("click", "purchase")("written"), of("view")("read"), of("signup")("replicated"), of("error")("freed")
    )


def fleet_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """FILE rows of backup systems: an order is a file, its priority the directory."""
    sizes = recipe_lines(spark, sf_dir).groupBy("file_id").agg(F.sum("size").alias("size_bytes"))
    orders = table(spark, sf_dir, "orders")
    return orders.join(sizes, orders.o_orderkey == sizes.file_id, "left").select(
        F.col("o_custkey").alias("system_id"), F.col("o_orderkey").alias("file_id"), F.col("o_orderpriority").alias("dir"),
        F.coalesce("size_bytes", F.lit(0)).alias("size_bytes"), F.col("o_orderdate").alias("mtime"),
    )


def primary_files(spark: SparkSession, sf_dir: str) -> DataFrame:
    """FILE rows of primary storage: pages by host and path prefix, documents by source."""
    path = F.regexp_replace("url", "[?#].*$", "")
    pages = table(spark, sf_dir, "pages").select(
        F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("system"), F.col("page_id").alias("file_id"),
        F.regexp_extract(path, "^[a-z]+://[^/]+(.*)/[^/]*$", 1).alias("dir"), F.octet_length("html").cast("long").alias("size_bytes"),
    )
    docs = table(spark, sf_dir, "documents").select(F.col("source").alias("system"), F.col("doc_id").alias("file_id"), F.col("lang").alias("dir"), F.octet_length("text").cast("long").alias("size_bytes"))
    return pages.withColumn("kind", F.lit("pages")).unionByName(docs.withColumn("kind", F.lit("documents")))


#: The same views for DuckDB, as a WITH prefix.
SQL = f"""
with recipe_part as (
  select 'database' as dataset, o_custkey as system_id, l_orderkey as file_id,
         row_number() over w - 1 as pos, (sum({UNIT} * p_size) over w - {UNIT} * p_size)::bigint as "offset",
         sha1(l_partkey::varchar) as fp, ({UNIT} * p_size)::int as size, o_orderdate as mtime, l_suppkey as supplier_id,
         sha1(l_partkey || '-' || l_suppkey) as fp_ps
  from lineitem join part on p_partkey = l_partkey join orders on o_orderkey = l_orderkey
  window w as (partition by l_orderkey order by {', '.join(LINE_ORDER)} rows unbounded preceding)
), chunks as (
  select sha1(p_partkey::varchar) as fp, ({UNIT} * p_size)::int as size, p_type as "type", p_partkey // 512 as container_id, p_partkey // 16 as region_id from part
), reports as (
  select user_id % 100 as system_id, ts::date as "day",
    coalesce(sum(round(value * 1024)::bigint) filter (event_type in ('click', 'purchase')), 0)::bigint as written,
    coalesce(sum(round(value * 1024)::bigint) filter (event_type = 'view'), 0)::bigint as "read",
    coalesce(sum(round(value * 1024)::bigint) filter (event_type = 'signup'), 0)::bigint as replicated,
    coalesce(sum(round(value * 1024)::bigint) filter (event_type = 'error'), 0)::bigint as freed
  from events group by all
), files as (
  select o_custkey as system_id, o_orderkey as file_id, o_orderpriority as dir, coalesce(s, 0)::bigint as size_bytes, o_orderdate as mtime
  from orders left join (select file_id, sum(size) as s from recipe_part group by 1) on file_id = o_orderkey
), primaries as (
  select regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) as system, page_id as file_id,
         regexp_extract(regexp_replace(url, '[?#].*$', ''), '^[a-z]+://[^/]+(.*)/[^/]*$', 1) as dir, strlen(html)::bigint as size_bytes, 'pages' as kind from pages
  union all select source, doc_id, lang, strlen(text)::bigint, 'documents' from documents
), trace as (
  select *, row_number() over (order by mtime, file_id, pos) - 1 as seq, sum(size) over (order by mtime, file_id, pos rows unbounded preceding)::bigint as end_byte from recipe_part
), flagged as (
  select *, row_number() over (partition by fp order by seq) = 1 as first_ref from trace
)
"""
