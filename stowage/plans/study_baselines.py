"""Registered queries of the baselines that share an operator with a method, and of the SQL surface."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stowage.functions import surface
from stowage.operators import accuracy, cache, dedup, overhead
from stowage.plans import study_units as U
from stowage.plans.durable import folder, written
from stowage.plans.registry import query
from stowage.plans.study_fleet import UNITS_SQL, ratio_sql, units
from stowage.sources import formats
from stowage.sources import tables as T
from stowage.sources.tables import SQL
from stowage.streaming import telemetry


@query("b02_whole_file_by_source", ratio_sql("source", source="(select coalesce(source, '') as source, sha1(coalesce(text, '')) as fp, strlen(coalesce(text, '')) as size from documents)"))
def b02(spark, d):
    return dedup.whole_file(T.table(spark, d, "documents").withColumn("source", F.coalesce("source", F.lit(""))), "text", ("source",))


@query("b04_rechunked_truth")
def b04(spark, d):
    """Full content cut again at every unit: what merging is measured against."""
    return accuracy.truth(U.series(spark, d), [U.SUB << i for i in range(7)], "dataset")


@query("b05_outside_measured", ratio_sql("system_id").replace(SQL, SQL + "select system_id, refs, uniques, round((logical_bytes / unique_bytes) / (1 + 30.0::double * refs / logical_bytes), 6) as net from (") + ")")
def b05(spark, d):
    r = dedup.by_system(T.recipe_lines(spark, d))
    f = overhead.factor(F.col("logical_bytes") / F.col("refs"))
    return r.select("system_id", "refs", "uniques", F.round(overhead.net_outside(F.col("logical_bytes") / F.col("unique_bytes"), f), 6).alias("net"))


_BOTH = " union all ".join(f"select '{m}' as mode, '{name}' as unit, stream, cache_units * {size} as cache_bytes, hit_ratio from ({U._curve_sql(unit, m)})" for m in ("write", "read") for unit, name, size in (("fp", "chunk", 30 if m == "write" else 8192), ("container_id", "container", 30 * 16 if m == "write" else U.CONTAINER * 4)))


@query("b06_chunk_lru", "with c as (" + _BOTH + "), b as (select mode, unit, stream, max(hit_ratio) as best from c group by all) select mode, unit, stream, best, min(cache_bytes)::bigint as cache_bytes from c join b using (mode, unit, stream) where hit_ratio >= best * 0.9 group by all")
def b06(spark, d):
    """Memory for 90 percent of the best ratio: caches of single chunks against caches of containers, writes and reads."""
    t = U.located(spark, d)
    parts = []
    for mode, lru, locality, sizes in (("write", cache.write_lru, cache.write_locality, (30, 30 * 16)), ("read", cache.read_lru, cache.read_locality, (8192, U.CONTAINER * 4))):
        for name, curve, size in (("chunk", lru, sizes[0]), ("container", locality, sizes[1])):
            need = cache.size_for(curve(t, U.SIZES, "system_id"), 0.9)
            parts.append(need.select(F.lit(mode).alias("mode"), F.lit(name).alias("unit"), "stream", "best", (F.col("cache_units") * size).cast("long").alias("cache_bytes")))
    return reduce(DataFrame.unionByName, parts)


_READS = {"container": U._curve_sql("container_id", "read"), "region": U._curve_sql("region_id", "read")}


@query("b09_container_vs_region", "select 'container' as unit, * from (" + _READS["container"] + ") union all select 'region', * from (" + _READS["region"] + ")")
def b09(spark, d):
    """The same reads served by whole containers and by regions."""
    t = U.located(spark, d)
    part = lambda unit: cache.read_locality(t, U.SIZES, "system_id", f"{unit}_id").withColumn("unit", F.lit(unit))
    return part("container").unionByName(part("region"))


@query("b11_sampled_vs_all", f"select stream, count(*) as sizes, max(abs(x.hit_ratio - y.hit_ratio)) as max_error, round(avg(abs(x.hit_ratio - y.hit_ratio)), 6) as mean_error from ({U._curve_sql('region_id', 'read', 'dataset')}) x join ({U._curve_sql('region_id', 'read', 'dataset', 8)}) y using (stream, cache_units) group by 1")
def b11(spark, d):
    """One unit in eight against the whole simulation."""
    t = written(U.located(spark, d), "located")
    return accuracy.sampling(cache.read_locality(t, U.SIZES, "dataset", "region_id"), cache.read_locality(t, U.SIZES, "dataset", "region_id", k=8))


# The SQL surface


@query("o_x01_sql_functions", UNITS_SQL + "select d, avg_size, round(d / (1 + f * (1 + d)), 6) as inside, round(d / (1 + f), 6) as outside, round((1 + f) / f, 6) as top from f")
def sql_functions(spark, d):
    surface.register(spark)
    rows = units(spark, d).select("d", "avg_size")
    return spark.sql("select d, avg_size, round(net_dedup_inside(d, f), 6) as inside, round(net_dedup_outside(d, f), 6) as outside, round(payoff_limit(f), 6) as top from (select *, :m / avg_size as f from {rows})", {"m": 30.0}, rows=rows)


@query("o_x01_log_bucket", SQL + "select bucket, count(*) as n from (select case when size_bytes = 0 then 0 else (2 ** floor(log2(size_bytes)))::bigint end as bucket from files) group by 1")
def log_buckets(spark, d):
    return T.fleet_files(spark, d).groupBy(surface.log_bucket("size_bytes").alias("bucket")).agg(F.count("*").alias("n"))


@query("o_x02_weighted_median", SQL + "select dir, min(size_bytes)::double as median from (select dir, size_bytes, sum(size_bytes) over (partition by dir order by size_bytes) as upto, sum(size_bytes) over (partition by dir) as total from files) where upto * 2 >= total group by 1")
def weighted_medians(spark, d):
    """Pre-aggregated to distinct sizes, so that the UDF's group is bounded by the values of a size."""
    sizes = T.fleet_files(spark, d).groupBy("dir", "size_bytes").agg(F.sum("size_bytes").alias("w"))
    return sizes.groupBy("dir").agg(surface.weighted_median("size_bytes", "w").alias("median"))


@query("o_x03_sweep_sizes", SQL + "select size, (1024 * pow(2, i))::bigint as cache_bytes from (select size, size::bigint * count(distinct fp) as stored from recipe_part group by size), range(0, 53) t(i) where 1024 * pow(2, i) <= stored")
def sweep(spark, d):
    """Cache sizes for the chunks of each size, by a lateral call: up to all that is stored of them."""
    surface.register(spark)
    stored = T.recipe_lines(spark, d).select("size", "fp").distinct().groupBy("size").agg(F.sum(F.col("size").cast("long")).alias("stored"))
    return spark.sql("select size, cache_bytes from {stored}, lateral sweep_sizes(1024, stored)", stored=stored)


@query("o_x03_chunk_text", "select doc_id, sum(strlen(text))::bigint as bytes from documents where strlen(text) > 0 group by 1")
def chunk_texts(spark, d):
    """Chunks of each text by a lateral call; their sizes add up to the text's."""
    surface.register(spark)
    docs = T.table(spark, d, "documents").select("doc_id", "text")
    return spark.sql("select doc_id, sum(size) as bytes from {docs}, lateral chunk_text(text, 1024) group by doc_id", docs=docs)


for _kind in formats.OPTIONS:

    def _round_trip(spark, d, kind=_kind):
        """Documents by language through a format and back."""
        docs = T.table(spark, d, "documents").select("doc_id", "text", "source", F.coalesce("lang", F.lit("none")).alias("lang"))
        path = f"{folder(spark)}/format-{kind}-{uuid.uuid4().hex}"
        formats.save(docs, path, kind, ("lang",), ("doc_id",))
        return formats.load(docs, path, kind).select("doc_id", "lang", "source", F.md5("text").alias("digest"))

    query(f"o_s02_{_kind}", "select doc_id, coalesce(lang, 'none') as lang, source, md5(text) as digest from documents")(_round_trip)


@query("o_st05_stream_join", "select w.user_id % 100 as system_id, count(*) as pairs from events w join events r on w.event_type = 'purchase' and r.event_type = 'signup' and r.user_id % 100 = w.user_id % 100 and r.ts between w.ts and w.ts + interval 1 hour group by 1")
def stream_join(spark, d):
    """Writes joined to the replications of the hour after, two streams, landed in files."""
    of = lambda kind: telemetry.events(spark, d).where(F.col("event_type") == kind).select("ts", F.pmod("user_id", F.lit(100)).alias("system_id"), "event_id")
    pairs = telemetry.landed(telemetry.replicated_within(of("purchase"), of("signup"), 1), f"{folder(spark)}/join-{uuid.uuid4().hex}")
    return pairs.groupBy(F.col("w_system").alias("system_id")).agg(F.count("*").alias("pairs"))
