"""Backup series made from the given tables: every choice is a hash of ids, none is random."""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from stowage.sources.tables import table

HORIZON = 56  # days of every series
DATASET_TASKS = 64  # tasks at least that the datasets of a series are dealt to


class Dataset(NamedTuple):
    """A stand-in's descriptor: full backups every ``full_days``; in between nothing (0), changed members (1) or all (2), daily; days that each are kept; members edited a day, in thousandths."""

    name: str
    kind: str
    content: str
    full_days: int
    between: int
    full_kept: int
    between_kept: int
    edit_pct: int
    schedule: str
    retention: str


#: Class, schedule and retention of eight kinds of dataset; series end after HORIZON days, so longer retentions keep all of it.
DATASETS = (
    Dataset("homedirs", "LT-B", "home directories", 28, 2, 365, 35, 10, "MF+DF", "1-3 years full, 5 weeks daily"),
    Dataset("database1", "B", "database", 28, 1, 30, 30, 30, "MF+DI", "1 month"),
    Dataset("email", "B", "email", 1, 0, 15, 0, 20, "DF", "15 days"),
    Dataset("fileservers", "B", "file servers", 7, 1, 90, 90, 5, "WF+DI", "3 months"),
    Dataset("mixed1", "B", "mixed", 28, 1, 60, 60, 15, "MF+DI", "1-3 months"),
    Dataset("mixed2", "B", "mixed", 7, 1, 150, 150, 10, "WF+DI", "4-6 months"),
    Dataset("workstations", "B", "workstations", 7, 1, 120, 120, 20, "WF+DI", "4 months"),
    Dataset("database2", "B", "database", 1, 0, 3, 0, 100, "DF", "3 days"),
)


def descriptors(spark: SparkSession) -> DataFrame:
    """dataset, class, type, schedule and retention of the stand-ins."""
    return spark.createDataFrame([(x.name, x.kind, x.content, x.schedule, x.retention) for x in DATASETS], "dataset string, class string, type string, schedule string, retention string")


def retained(members: DataFrame) -> DataFrame:
    """References of the backups that are kept at the end: dataset, day, member, fp, size, mtime.

    ``members`` are (dataset, member, bytes). A member's chunk is its version:
    the last day on which its hash says that it was edited; a version adds its
    day's number of bytes. Incrementals hold members edited that day.
    """
    sets = members.sparkSession.createDataFrame([(x.name, x.full_days, x.between, x.full_kept, x.between_kept, x.edit_pct) for x in DATASETS], "dataset string, full_days int, between int, full_kept int, between_kept int, edit_pct int")
    days = members.join(F.broadcast(sets), "dataset").withColumn("day", F.explode(F.sequence(F.lit(0), F.lit(HORIZON - 1))))
    chance = F.pmod(F.conv(F.substring(F.md5(F.concat_ws("-", "member", "day")), 1, 8), 16, 10).cast("long"), F.lit(1000))
    days = days.withColumn("edited", (F.col("day") > 0) & (chance < F.col("edit_pct")))
    last = F.max(F.when(F.col("edited"), F.col("day"))).over(Window.partitionBy("dataset", "member").orderBy("day").rowsBetween(Window.unboundedPreceding, 0))
    full = F.col("day") % F.col("full_days") == 0
    kept = (full & (F.col("day") >= HORIZON - F.col("full_kept"))) | (~full & (F.col("between") > 0) & (F.col("day") >= HORIZON - F.col("between_kept")) & ((F.col("between") == 2) | F.col("edited")))
    rows = days.withColumn("version", F.coalesce(last, F.lit(0))).where(kept)
    day = F.date_add(F.lit("2024-01-01").cast("date"), F.col("day")).alias("mtime")
    return rows.select("dataset", "day", "member", F.md5(F.concat_ws("/", "dataset", "member", "version")).alias("fp"), (F.col("bytes") + F.col("version")).cast("long").alias("size"), day)


def bucket(*parts: Column) -> Column:
    """0..99 from the md5 of the parts."""
    return F.pmod(F.conv(F.substring(F.md5(F.concat_ws("-", *parts)), 1, 8), 16, 10).cast("long"), F.lit(100))


def parts(members: DataFrame, generations: int = 10, edit_pct: int = 10, grow_pct: int = 0, incrementals: bool = False, retention: int = 0, ordered: bool = True) -> DataFrame:
    """Backup files (dataset, file_id: the generation) of ``members`` (dataset, member, text) in parts: content of each member, in a tar's order.

    ``ordered``: a task holds all members of a dataset, one after the other, each
    with its generations. Texts are shuffled once, before generations multiply them.
    Rows of a repeated member follow their texts. A member is edited in a generation when its hash says so: a token goes in at
    a hashed byte; edits stay. ``grow_pct`` of the members appear only in later
    generations. Incrementals hold changed members only (odd generations).
    """
    text = F.encode(F.coalesce("text", F.lit("")), "UTF-8")
    rows = members.select("dataset", "member", text.alias("data"))
    if ordered:
        tasks = max(DATASET_TASKS, int(members.sparkSession.conf.get("spark.sql.shuffle.partitions")))
        rows = rows.repartition(tasks, "dataset").sortWithinPartitions("dataset", "member", "data")
    born = F.when(bucket(F.lit("born"), F.col("member").cast("string")) < grow_pct, 1 + F.pmod(bucket(F.lit("generation"), F.col("member").cast("string")), F.lit(max(1, generations - 1)))).otherwise(0).cast("int")
    rows = rows.withColumn("born", born).withColumn("gen", F.explode(F.sequence(F.lit(0), F.lit(generations - 1)))).where("gen >= born")

    def edited(g: Column) -> Column:
        return (g > 0) & (bucket(F.col("member").cast("string"), g.cast("string")) < edit_pct)

    def insert(data: Column, g: Column) -> Column:
        h = F.conv(F.substring(F.md5(F.concat_ws("/", F.col("member").cast("string"), g.cast("string"))), 1, 8), 16, 10).cast("long")
        at = F.pmod(h, F.octet_length(data) + 1).cast("int")
        token = F.encode(F.concat(F.lit("<"), F.col("member").cast("string"), F.lit("."), g.cast("string"), F.lit(">")), "UTF-8")
        return F.concat(F.substring(data, F.lit(1), at), token, F.substring(data, at + 1, F.octet_length(data)))

    data = F.aggregate(F.sequence(F.lit(0), F.col("gen")), F.col("data"), lambda d, g: F.when(edited(g), insert(d, g)).otherwise(d))
    rows = rows.withColumn("data", data).withColumn("changed", edited(F.col("gen")) | (F.col("gen") == F.col("born")))
    if incrementals:
        rows = rows.where("gen % 2 = 0 or changed")
    if retention:
        rows = rows.where(F.col("gen") >= generations - retention)
    day = F.date_add(F.lit("2024-01-01").cast("date"), (F.col("gen") * 7).cast("int"))
    return rows.select("dataset", F.col("gen").alias("file_id"), "member", F.col("data").alias("content"), day.cast("timestamp").alias("mtime"))


def series(members: DataFrame, generations: int = 10, edit_pct: int = 10, grow_pct: int = 0, incrementals: bool = False, retention: int = 0) -> DataFrame:
    """The files of ``parts``, each whole in one cell: for small ones."""
    rows = parts(members, generations, edit_pct, grow_pct, incrementals, retention, ordered=False)
    packed = rows.groupBy("dataset", "file_id", "mtime").agg(F.array_sort(F.collect_list(F.struct("member", "content"))).alias("m"))
    joined = F.unhex(F.array_join(F.transform("m", lambda x: F.hex(x["content"])), ""))
    return packed.select("dataset", "file_id", joined.alias("content"), "mtime")


def conversation_members(spark: SparkSession, sf_dir: str) -> DataFrame:
    turns = table(spark, sf_dir, "conversations").groupBy("conv_id").agg(F.array_sort(F.collect_list(F.struct("turn", "text"))).alias("t"))
    return turns.select(F.lit("email").alias("dataset"), F.col("conv_id").alias("member"), F.array_join(F.transform("t", lambda x: x["text"]), "\n").alias("text"))


def expire(files: DataFrame, retention: int) -> DataFrame:
    """Per dataset and generation: logical bytes written, and freed by retention. Files are whole or in parts."""
    sizes = files.groupBy("dataset", F.col("file_id").alias("gen")).agg(F.sum(F.octet_length("content").cast("long")).alias("written"))
    freed = sizes.select("dataset", (F.col("gen") + retention).alias("gen"), F.col("written").alias("freed"))
    return sizes.join(freed, ["dataset", "gen"], "left").fillna(0, ["freed"])
