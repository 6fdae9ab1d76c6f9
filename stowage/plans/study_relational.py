"""Registered queries of the operators around the methods: joins, sets, windows, functions, streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window
from pyspark.sql import functions as F

from stowage.plans.durable import folder
from stowage.plans.registry import query
from stowage.plans.rules import heavy_hitters
from stowage.sources import tables as T
from stowage.sources.tables import SQL
from stowage.streaming import telemetry


@query("o_j05_range_join", SQL + "select f.file_id, count(*) as reports from files f join reports r on r.system_id = f.system_id % 100 and r.\"day\" between date '2024-01-01' and date '2024-01-01' + (f.size_bytes % 30)::int group by 1")
def range_join(spark, d):
    """Reports inside each file's window: an equi-join with a residual range."""
    f = T.fleet_files(spark, d).select("file_id", F.pmod("system_id", F.lit(100)).alias("system_id"), (F.col("size_bytes") % 30).cast("int").alias("days"))
    first = F.lit("2024-01-01").cast("date")
    return f.join(T.reports(spark, d), "system_id").where((F.col("day") >= first) & (F.col("day") <= F.date_add(first, F.col("days")))).groupBy("file_id").agg(F.count("*").alias("reports"))


@query("o_j06_asof", SQL + "select event_id, (select max(\"day\") from reports r where r.system_id = user_id % 100 and r.\"day\" < ts::date)::varchar as \"day\" from events")
def asof(spark, d):
    """The last report before each event's day: union and a running last value."""
    e = T.table(spark, d, "events").select(F.pmod("user_id", F.lit(100)).alias("system_id"), F.to_date("ts").alias("at"), "event_id", F.lit(None).cast("date").alias("day"), F.lit(0).alias("kind"))
    r = T.reports(spark, d).select("system_id", F.col("day").alias("at"), F.lit(None).cast("long").alias("event_id"), "day", F.lit(1).alias("kind"))
    w = Window.partitionBy("system_id").orderBy("at", "kind").rowsBetween(Window.unboundedPreceding, 0)
    return e.unionByName(r).withColumn("day", F.last("day", ignorenulls=True).over(w)).where("kind = 0").select("event_id", F.col("day").cast("string").alias("day"))


@query("o_j07_semi_anti", SQL + "select count(*) filter (hit) as again, count(*) filter (not hit) as fresh from (select fp in (select fp from recipe_part where mtime < timestamp '1998-01-01') as hit from recipe_part where mtime >= timestamp '1998-01-01')")
def semi_anti(spark, d):
    r = T.recipe_lines(spark, d)
    old, new = r.where("mtime < '1998-01-01'").select("fp").distinct(), r.where("mtime >= '1998-01-01'")
    return new.join(old, "fp", "left_semi").agg(F.count("*").alias("again")).crossJoin(new.join(old, "fp", "left_anti").agg(F.count("*").alias("fresh")))


@query("o_j08_full_outer", "select count(*) as rows, count(d.doc_id) as documents, count(l.doc_id) as labelled from documents d full join labels l using (doc_id)")
def full_outer(spark, d):
    docs, labels = T.table(spark, d, "documents").select(F.col("doc_id").alias("d")), T.table(spark, d, "labels").select(F.col("doc_id").alias("l"))
    return docs.join(labels, F.col("d") == F.col("l"), "full").agg(F.count("*").alias("rows"), F.count("d").alias("documents"), F.count("l").alias("labelled"))


@query("o_a03_cube", "select c_mktsegment, c_nationkey, count(*) as n from customer group by cube(c_mktsegment, c_nationkey)")
def cube(spark, d):
    return T.table(spark, d, "customer").cube("c_mktsegment", "c_nationkey").agg(F.count("*").alias("n"))


@query("o_a05_statistics", SQL + "select dir, round(stddev_samp(size_bytes), 4) as sd, max(size_bytes) as top, count(distinct system_id) as systems, bool_and(size_bytes >= 0) as sane from files group by 1")
def statistics(spark, d):
    return T.fleet_files(spark, d).groupBy("dir").agg(F.round(F.stddev("size_bytes"), 4).alias("sd"), F.max("size_bytes").alias("top"), F.count_distinct("system_id").alias("systems"), F.bool_and(F.col("size_bytes") >= 0).alias("sane"))


@query("o_w01_ranking", SQL + "select file_id, row_number() over w as rn, rank() over w2 as rk, dense_rank() over w2 as dr, ntile(4) over w as nt from files window w as (partition by system_id order by size_bytes, file_id), w2 as (partition by system_id order by size_bytes)")
def ranking(spark, d):
    w, w2 = Window.partitionBy("system_id").orderBy("size_bytes", "file_id"), Window.partitionBy("system_id").orderBy("size_bytes")
    return T.fleet_files(spark, d).select("file_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(w2).cast("long").alias("rk"), F.dense_rank().over(w2).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("nt"))


@query("o_t01_hottest", SQL + "select fp, count(*) as n from recipe_part group by 1 order by n desc, fp limit 20")
def hottest(spark, d):
    return T.recipe_lines(spark, d).groupBy("fp").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "fp").limit(20)


@query("o_u01_sets", SQL + "select (select count(*) from (select fp from recipe_part where supplier_id % 2 = 0 intersect select fp from recipe_part where supplier_id % 2 = 1)) as both, (select count(*) from (select fp from recipe_part where supplier_id % 2 = 0 except select fp from recipe_part where supplier_id % 2 = 1)) as one")
def sets(spark, d):
    r = T.recipe_lines(spark, d)
    a, b = r.where("supplier_id % 2 = 0").select("fp"), r.where("supplier_id % 2 = 1").select("fp")
    return a.intersect(b).agg(F.count("*").alias("both")).crossJoin(a.exceptAll(a.intersect(b)).select("fp").distinct().join(b, "fp", "left_anti").agg(F.count("*").alias("one")))


@query("o_heavy_hitters", SQL + "select fp, count(*) as n from recipe_part group by 1 having count(*) >= 0.006 * (select count(*) from recipe_part)")
def hitters(spark, d):
    return heavy_hitters(T.recipe_lines(spark, d), "fp", 0.006)


@query("o_st02_weekly", "select (epoch(time_bucket(interval 7 days, ts, timestamp '1970-01-01')) // 86400)::bigint as first_day, user_id % 100 as system_id, coalesce(sum(round(value * 1024)::bigint) filter (event_type in ('click', 'purchase')), 0)::bigint as written from events group by all")
def weekly(spark, d):
    """Tumbling weeks of the event stream, run over all files and returned whole."""
    rows = telemetry.kept(telemetry.weekly(telemetry.events(spark, d)), f"{folder(spark)}/weekly-{uuid.uuid4().hex}")
    return rows.select(F.floor(F.unix_timestamp("w.start") / 86400).alias("first_day"), "system_id", "written")


@query("o_st02_sessions", "with e as (select user_id % 100 as system_id, ts, case when ts - lag(ts) over w <= interval 30 minutes then 0 else 1 end as opens from events window w as (partition by user_id % 100 order by ts)), g as (select *, sum(opens) over (partition by system_id order by ts, opens desc rows unbounded preceding) as g from e) select epoch_us(min(ts)) as first_us, epoch_us(max(ts) + interval 30 minutes) as end_us, system_id, count(*) as n from g group by system_id, g")
def sessions(spark, d):
    rows = telemetry.kept(telemetry.sessions(telemetry.events(spark, d)), f"{folder(spark)}/sessions-{uuid.uuid4().hex}")
    return rows.select(F.unix_micros("w.start").alias("first_us"), F.unix_micros("w.end").alias("end_us"), "system_id", "n")


@query("o_st03_inline_dedup", "select count(*) as stored from (select distinct user_id % 100 as fp from events)")
def dedup_stream(spark, d):
    chunks = telemetry.events(spark, d).select(F.pmod("user_id", F.lit(100)).alias("fp"), F.col("ts").alias("mtime"))
    return telemetry.kept(telemetry.inline_dedup(chunks), f"{folder(spark)}/inline-{uuid.uuid4().hex}", "append").agg(F.count("*").alias("stored"))


@query("o_st04_online_lru", "with a as (select user_id % 100 as stream, event_type as unit, row_number() over (partition by user_id % 100 order by event_id) as pos from events), l as (select *, coalesce(lag(pos) over (partition by stream, unit order by pos), 0) as prev from a), d as (select i.*, case when prev > 0 then (select count(*) from l j where j.stream = i.stream and j.pos > i.prev and j.pos < i.pos and j.prev <= i.prev) end as distance from l i) select stream, count(*) as refs, count(*) filter (distance < 3) as hits from d group by 1")
def online(spark, d):
    rows = telemetry.events(spark, d).select(F.pmod("user_id", F.lit(100)).alias("stream"), F.col("event_id").alias("pos"), F.col("event_type").alias("unit"))
    return telemetry.kept(telemetry.online_lru(rows, 3), f"{folder(spark)}/lru-{uuid.uuid4().hex}", "update").groupBy("stream").agg(F.max("refs").alias("refs"), F.max("hits").alias("hits"))
