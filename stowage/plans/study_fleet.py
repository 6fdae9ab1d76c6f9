"""Registered queries of the fleet, dedup and overhead methods, each with its SQL."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stowage.operators import dedup, distributions, fleet, overhead, traces
from stowage.plans.registry import query
from stowage.sources import tables as T
from stowage.sources.tables import SQL

AS_OF = "2001-08-02"
CAPACITY = 1_500_000


def hist_sql(source: str, value: str, weight: str = "1", by: str = "", kind: str = "log2", width: float = 0.1) -> str:
    """The histogram over a FROM clause, for DuckDB."""
    comma, part = (f"{by}, ", f"partition by {by}") if by else ("", "")
    if kind == "log2":
        bucket, low, high = f"case when {value} < 0 then null when floor({value}) < 1 then -1 else length(bin(floor({value})::bigint)) - 1 end", "case when bucket < 0 then 0.0 else pow(2.0, bucket) end", "pow(2.0, bucket + 1)"
    elif kind == "log10":
        bucket, low, high = f"case when {value} < 0 then null when floor({value}) < 1 then -1 else length(floor({value})::bigint::varchar) - 1 end", "case when bucket < 0 then 0.0 else pow(10.0, bucket) end", "pow(10.0, bucket + 1)"
    else:
        bucket, low, high = f"floor({value} / {width}::double)", f"bucket * {width}::double", f"(bucket + 1) * {width}::double"
    return f"""select {comma}bucket, ({low})::double as lo, ((({low}) + ({high})) / 2)::double as mid, ({high})::double as hi, n, weight,
      round(weight / nullif(sum(weight) over ({part}), 0), 6) as p, round(sum(weight) over ({part} order by bucket) / nullif(sum(weight) over ({part}), 0), 6) as cdf
      from (select {comma}({bucket})::int as bucket, count(*) as n, sum({weight})::double as weight from {source} group by all) where bucket is not null"""


SYSTEMS_SQL = SQL + f""", systems as (
  select c_custkey as system_id, r_name as region, n_name as nation, c_mktsegment as segment, (select min(o_orderdate) from orders where o_custkey = c_custkey)::date as first_seen,
         coalesce((select sum(o_totalprice) from orders where o_custkey = c_custkey), 0)::double as used, ({CAPACITY}.0 * (1 + c_custkey % 8))::double as capacity
  from customer join nation on n_nationkey = c_nationkey join region on r_regionkey = n_regionkey)"""


def systems(spark, d) -> DataFrame:
    """SYSTEM rows: customers with first report, use and capacity."""
    seen = T.table(spark, d, "orders").groupBy("o_custkey").agg(F.min("o_orderdate").cast("date").alias("first_seen"), F.sum("o_totalprice").alias("used"))
    nation = T.table(spark, d, "nation").join(T.table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    c = T.table(spark, d, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).join(seen, F.col("c_custkey") == F.col("o_custkey"), "left")
    return c.select(
        F.col("c_custkey").alias("system_id"), F.col("r_name").alias("region"), F.col("n_name").alias("nation"), F.col("c_mktsegment").alias("segment"),
        "first_seen", F.coalesce("used", F.lit(0.0)).alias("used"), (F.lit(float(CAPACITY)) * (1 + F.pmod("c_custkey", F.lit(8)))).alias("capacity"),
    )


@query("m01_valid_systems", SYSTEMS_SQL + f"select system_id, first_seen::varchar as first_seen, round(used, 2) as used, capacity from systems where first_seen + interval 3 month < date '{AS_OF}' and used > capacity * 0.025")
def m01(spark, d):
    return fleet.valid_systems(systems(spark, d), AS_OF).select("system_id", F.col("first_seen").cast("string").alias("first_seen"), F.round("used", 2).alias("used"), "capacity")


@query("m02_week_snapshot", SQL + "select system_id, max(\"day\")::varchar as \"day\", arg_max(written, \"day\") as written, arg_max(\"read\", \"day\") as \"read\", arg_max(replicated, \"day\") as replicated, arg_max(freed, \"day\") as freed from reports where \"day\" >= date '2024-01-08' and \"day\" < date '2024-01-15' group by 1")
def m02(spark, d):
    return fleet.week_snapshot(T.reports(spark, d), "2024-01-08").withColumn("day", F.col("day").cast("string"))


@query("m03a_recipe", SQL + 'select dataset, system_id, file_id, pos, "offset", fp, size, mtime::varchar as mtime, supplier_id from recipe_part')
def m03a(spark, d):
    return T.recipe_lines(spark, d).withColumn("mtime", F.col("mtime").cast("string"))


@query("m04_trace", SQL + 'select file_id, pos, r.size, r.fp, "type", container_id, region_id from recipe_part r left join chunks using (fp)')
def m04(spark, d):
    return traces.build(T.recipe_lines(spark, d), T.chunks_part(spark, d)).select("file_id", "pos", "size", "fp", "type", "container_id", "region_id")


@query("b07_lookup_trace", SQL + 'select file_id, pos, r.size, r.fp, "type", container_id, region_id from recipe_part r left join chunks using (fp)')
def b07(spark, d):
    return traces.build(T.recipe_lines(spark, d), T.chunks_part(spark, d), "lookup").select("file_id", "pos", "size", "fp", "type", "container_id", "region_id")


def trace(spark, d) -> DataFrame:
    return traces.concat(T.recipe_lines(spark, d))


@query("m05_concat", SQL + "select file_id, pos, fp, seq, end_byte from trace")
def m05(spark, d):
    return trace(spark, d).select("file_id", "pos", "fp", "seq", "end_byte")


@query("m06_first_location", SQL + "select seq, fp, first_value(file_id) over (partition by fp order by seq) as container_id, first_value(pos) over (partition by fp order by seq) as region_id from trace")
def m06(spark, d):
    located = trace(spark, d).withColumn("container_id", F.col("file_id")).withColumn("region_id", F.col("pos"))
    return traces.first_location(located).select("seq", "fp", "container_id", "region_id")


@query("m07_first_flag", SQL + "select seq, fp, first_ref from flagged")
def m07(spark, d):
    return traces.mark_first(trace(spark, d)).select("seq", "fp", "first_ref")


INTERVALS = ", cut as (select *, least(9, floor((end_byte - size) * 10 / (select max(end_byte) from trace)))::int as \"interval\" from flagged)"


@query("m08_intervals", SQL + INTERVALS + 'select "interval", count(*) as refs, sum(size)::bigint as bytes from cut group by 1')
def m08(spark, d):
    return traces.intervals(trace(spark, d), 10).groupBy("interval").agg(F.count("*").alias("refs"), F.sum("size").alias("bytes"))


@query("m08_by_dedup", SQL + ", n as (select greatest(1, round(sum(l) / sum(one)))::bigint as n from (select sum(size) as l, min(size) as one from recipe_part group by fp)), parts as (select least(n - 1, floor((end_byte - size) * n / (select max(end_byte) from trace)))::int as \"interval\", size from flagged, n) select \"interval\", count(*) as refs, sum(size)::bigint as bytes from parts group by 1")
def m08_dedup(spark, d):
    """As many intervals as the dedup ratio says that there are backups."""
    t = trace(spark, d)
    return traces.intervals(t, traces.n_intervals(t)).groupBy("interval").agg(F.count("*").alias("refs"), F.sum("size").alias("bytes"))


@query("m09_portion", SQL + INTERVALS + 'select seq, fp, size from cut where "interval" = 9')
def m09(spark, d):
    return traces.portion(traces.intervals(trace(spark, d), 10)).select("seq", "fp", "size")


@query("m10_collection_saving", SQL + "select count(*) as refs, count(distinct fp) as uniques, round(count(*) / count(distinct fp), 6) as saving from recipe_part")
def m10(spark, d):
    return dedup.collection_saving(T.recipe_lines(spark, d))


@query("m11_hist_cdf", SQL + hist_sql("files", "size_bytes", "size_bytes", kind="log10"))
def m11(spark, d):
    return distributions.hist_cdf(T.fleet_files(spark, d), "size_bytes", "size_bytes", base=10)


QUANTILE = "select {by}min(v) as value from (select {by}v, sum(w) over ({part} order by v) as run, sum(w) over ({part}) as total from (select {by}{v} as v, sum({w}) as w from {src} where {w} > 0 group by all)) where run >= total * 0.5 {group}"


@query("m12_weighted_quantile", SQL + QUANTILE.format(by="dir, ", part="partition by dir", v="size_bytes", w="size_bytes", src="files", group="group by 1"))
def m12(spark, d):
    return distributions.weighted_quantile(T.fleet_files(spark, d), "size_bytes", "size_bytes", by=("dir",))


_BUCKETS = "select dir, case when floor(size_bytes) < 1 then -1 else length(bin(size_bytes)) - 1 end as b, sum(size_bytes) as w, min(size_bytes) as lo, max(size_bytes) as hi from files where size_bytes > 0 group by all"


@query("m12_weighted_quantile_approx", SQL + "select dir, arg_min(lo + (hi - lo) * (total * 0.5::double - run + w) / w, b)::double as value from (select *, sum(w) over (partition by dir order by b) as run, sum(w) over (partition by dir) as total from (" + _BUCKETS + ")) where run >= total * 0.5 group by 1")
def m12a(spark, d):
    return distributions.weighted_quantile(T.fleet_files(spark, d), "size_bytes", "size_bytes", by=("dir",), exact=False)


@query("m13_summary", SQL + """, b as (select dir, case when size_bytes < 1 then -1 else length(bin(size_bytes)) - 1 end::int as b, count(*) as n from files group by all)
select dir, count(*) as n, round(avg(size_bytes), 6) as mean, round(quantile_cont(size_bytes, 0.5), 6)::double as median, (select b from b where b.dir = files.dir order by b.n desc, b limit 1) as mode_bucket from files group by dir""")
def m13(spark, d):
    return distributions.summary(T.fleet_files(spark, d), "size_bytes", ("dir",))


@query("m14_file_size", SQL + hist_sql("files", "size_bytes", "size_bytes"))
def m14(spark, d):
    return fleet.file_size(T.fleet_files(spark, d))


@query("m15_file_count", SQL + hist_sql("(select system_id, count(*) as n_files from files group by 1)", "n_files"))
def m15(spark, d):
    return fleet.file_count(T.fleet_files(spark, d))


@query("m16_dir_count", SQL + hist_sql("(select system_id, count(distinct dir) as n_dirs from files group by 1)", "n_dirs"))
def m16(spark, d):
    return fleet.dir_count(T.fleet_files(spark, d))


@query("m17_files_per_dir", SQL + hist_sql("(select system_id, count(*) / count(distinct dir) as ratio from files group by 1)", "ratio"))
def m17(spark, d):
    return fleet.files_per_dir(T.fleet_files(spark, d))


@query("m18_file_age", SQL + hist_sql(f"(select date_diff('day', mtime::date, date '{AS_OF}') as age_days, size_bytes from files)", "age_days", "size_bytes"))
def m18(spark, d):
    return fleet.file_age(T.fleet_files(spark, d), F.lit(AS_OF).cast("date"))


@query("m18_median_age", SQL + "select round(value / 7, 6) as median_age_weeks, round(2 * value / 7, 6) as implied_retention_weeks from (" + QUANTILE.format(by="", part="", v=f"date_diff('day', mtime::date, date '{AS_OF}')", w="size_bytes", src="files", group="") + ")")
def m18m(spark, d):
    return fleet.median_age(T.fleet_files(spark, d), F.lit(AS_OF).cast("date"))


CHURN = """, weeks as (select system_id, date_trunc('week', "day")::date as week, sum(written)::bigint as written, sum(freed)::bigint as freed from reports group by all
), stock as (select *, coalesce(sum(written - freed) over (partition by system_id order by week rows between unbounded preceding and 1 preceding), 0)::bigint as stock_start from weeks)
"""


def churn_sql(moved: str, base: str = "stock_start") -> str:
    return SQL + CHURN + f"select system_id, week::varchar as week, stock_start, written, freed, case when {base} > 0 then round({moved} / ({base})::double, 6) end as churn from stock"


@query("m19_churn", churn_sql("freed"))
def m19(spark, d):
    return fleet.weekly_churn(T.reports(spark, d)).withColumn("week", F.col("week").cast("string"))


@query("m19_churn_written", churn_sql("written"))
def m19w(spark, d):
    return fleet.weekly_churn(T.reports(spark, d), "written").withColumn("week", F.col("week").cast("string"))


@query("m19_churn_min_mean", churn_sql("least(freed, written)", "stock_start + (written - freed) / 2"))
def m19m(spark, d):
    return fleet.weekly_churn(T.reports(spark, d), "min", "mean").withColumn("week", F.col("week").cast("string"))


@query("m20_implied_retention", f"select system_id, week, round(1 / nullif(churn, 0), 6) as implied_weeks from ({churn_sql('freed')})")
def m20(spark, d):
    return fleet.weekly_churn(T.reports(spark, d)).select("system_id", F.col("week").cast("string").alias("week"), fleet.implied_retention(F.col("churn")).alias("implied_weeks"))


@query("m21_write_ratio", SQL + 'select system_id, sum(written)::bigint as written, sum("read")::bigint as "read", round(sum(written) / nullif(sum(written) + sum("read"), 0)::double, 6) as write_share from reports group by 1')
def m21(spark, d):
    return fleet.write_ratio(T.reports(spark, d))


@query("m22_replication", SQL + "select system_id, sum(written)::bigint as written, sum(replicated)::bigint as replicated, round(sum(replicated) / nullif(sum(written), 0)::double, 6) as replicated_share from reports where \"day\" > date '2024-01-21' and \"day\" <= date '2024-01-28' group by 1 having sum(replicated) > 0")
def m22(spark, d):
    return fleet.replication(T.reports(spark, d), "2024-01-28")


@query("m23_fullness", SYSTEMS_SQL + hist_sql("(select least(1.0::double, used / capacity) as f from systems)", "f", kind="width"))
def m23(spark, d):
    return fleet.fullness(systems(spark, d))


RATIO = "count(*) as refs, count(distinct {fp}) as uniques, sum(size)::bigint as logical_bytes, {u}::bigint as unique_bytes, round(sum(size) / {u}, 6) as ratio"


def ratio_sql(by: str = "", fp: str = "fp", source: str = "recipe_part", where: str = "") -> str:
    comma = f"{by}, " if by else ""
    return SQL + f"select {comma}sum(refs)::bigint as refs, count(*) as uniques, sum(bytes)::bigint as logical_bytes, sum(one)::bigint as unique_bytes, round(sum(bytes) / nullif(sum(one), 0), 6) as ratio from (select {comma}{fp} as f, count(*) as refs, sum(size) as bytes, min(size) as one from {source} {where} group by all) {'group by ' + by if by else ''}"


@query("m24_dedup_distribution", SQL + "select count(*) as systems, round(avg(l / u), 6) as mean_of_ratios, round(sum(l) / sum(u), 6) as ratio_of_totals from (select system_id, sum(b) as l, sum(one) as u from (select system_id, fp, sum(size) as b, min(size) as one from recipe_part group by all) group by 1)")
def m24(spark, d):
    return dedup.distribution(T.recipe_lines(spark, d))


@query("m24_dedup_by_supplier", ratio_sql("supplier_id"))
def m24s(spark, d):
    return dedup.by_system(T.recipe_lines(spark, d), "supplier_id")


@query("m26_compare", SQL + "select kind, count(size_bytes) as n, round(avg(size_bytes), 6) as mean, round(quantile_cont(size_bytes, 0.5), 6)::double as median from (select 'backup' as kind, size_bytes from files union all select kind, size_bytes from primaries) group by 1")
def m26(spark, d):
    both = T.fleet_files(spark, d).select(F.lit("backup").alias("kind"), "size_bytes").unionByName(T.primary_files(spark, d).select("kind", "size_bytes"))
    return fleet.compare(both, "kind", "size_bytes")


@query("m58_ingest", SQL + "select year::int as year, round(kb * pow(2.0, year / 2), 3) as weekly_kb, round(kb * pow(2.0, year / 2) / 10, 3) as weekly_kb_dedup from (select avg(kb) as kb from (select sum(written) as kb from reports group by date_trunc('week', \"day\"))), range(0, 7) t(year)")
def m58(spark, d):
    return fleet.ingest_projection(T.reports(spark, d))


@query("m27_dedup_ratio", ratio_sql())
def m27(spark, d):
    return dedup.ratio(T.recipe_lines(spark, d))


@query("m27_dedup_ratio_part_supp", ratio_sql(fp="fp_ps"))
def m27p(spark, d):
    return dedup.ratio(T.recipe_lines(spark, d, "part_supp"))


@query("m27a_ratio_hll")
def m27h(spark, d):
    return dedup.ratio_approx(T.recipe_lines(spark, d))


@query("m27a_hll_error", SQL + "select count(*) as refs, count(distinct fp) as uniques, true as within_3_percent from recipe_part")
def m27e(spark, d):
    """The sketch's count against the exact one."""
    exact = dedup.ratio(T.recipe_lines(spark, d)).select("refs", F.col("uniques").alias("exact"))
    near = F.abs(F.col("uniques") / F.col("exact") - 1) <= 0.03
    return dedup.ratio_approx(T.recipe_lines(spark, d)).join(exact, "refs").select("refs", F.col("exact").alias("uniques"), near.alias("within_3_percent"))


@query("m27a_ratio_sample", ratio_sql(source="(select * from recipe_part where ('0x' || md5(fp)[1:8])::bigint % 8 = 0)"))
def m27s(spark, d):
    return dedup.ratio_approx(T.recipe_lines(spark, d), "sample")


WEEKS = "(select date_trunc('week', mtime) as week, sum(b) as l, sum(one) as u from (select mtime, fp, sum(size) as b, min(size) as one from (select date_trunc('week', mtime) as mtime, fp, size from recipe_part) group by all) group by 1)"


@query("m28_window_dedup", SQL + f"select count(*) as weeks, round(avg(l / u), 6) as ratio from {WEEKS}")
def m28(spark, d):
    return dedup.windowed(T.recipe_lines(spark, d))


@query("m28_window_dedup_pooled", SQL + f"select count(*) as weeks, round(sum(l) / sum(u), 6) as ratio from {WEEKS}")
def m28p(spark, d):
    return dedup.windowed(T.recipe_lines(spark, d), "pooled")


AGE = "(select date_diff('day', min(mtime)::date, date '" + AS_OF + "') as age, min(size) as size from recipe_part group by fp)"


@query("m29_median_age", SQL + "select value as median_age_days from (" + QUANTILE.format(by="", part="", v="age", w="size", src=AGE, group="") + ")")
def m29(spark, d):
    return dedup.median_age(T.recipe_lines(spark, d), F.lit(AS_OF).cast("date")).select(F.col("median_age_days").cast("long").alias("median_age_days"))


@query("m29_median_age_logical", SQL + "select value as median_age_days from (" + QUANTILE.format(by="", part="", v=f"date_diff('day', mtime::date, date '{AS_OF}')", w="size", src="recipe_part", group="") + ")")
def m29l(spark, d):
    return dedup.median_age(T.recipe_lines(spark, d), F.lit(AS_OF).cast("date"), "logical").select(F.col("median_age_days").cast("long").alias("median_age_days"))


@query("m30_dataset_summary", SQL + f"select 'database' as dataset, sum(size)::bigint as size_bytes, round(sum(size) / (select sum(size) from (select min(size) as size from recipe_part group by fp)), 6) as dedup, (select round(avg(l / u), 6) from {WEEKS}) as week_dedup, (select round(value / 7, 6) from (" + QUANTILE.format(by="", part="", v="age", w="size", src=AGE, group="") + ")) as median_age_weeks from recipe_part")
def m30(spark, d):
    return dedup.dataset_summary(T.recipe_lines(spark, d), F.lit(AS_OF).cast("date"))


@query("m31_whole_file", ratio_sql(source="(select sha1(coalesce(text, '')) as fp, strlen(coalesce(text, '')) as size from documents)"))
def m31(spark, d):
    return dedup.whole_file(T.table(spark, d, "documents"), "text")


@query("m31_whole_file_recipe", ratio_sql(source="(select sha1(string_agg(fp, '' order by pos)) as fp, sum(size) as size from recipe_part group by file_id)"))
def m31r(spark, d):
    return dedup.whole_file_of_recipe(T.recipe_lines(spark, d))


#: Dedup d, size and overhead share f of the order lines' chunks, by chunk size.
UNITS_SQL = SQL + ", u as (select count(*) / count(distinct fp) as d, size::bigint as avg_size from recipe_part group by size), f as (select *, 30.0::double / avg_size as f from u) "


def units(spark, d) -> DataFrame:
    """d, avg_size and f of every chunk size of the order lines."""
    r = dedup.ratio(T.recipe_lines(spark, d).withColumn("avg_size", F.col("size").cast("long")), ("avg_size",))
    return r.select((F.col("refs") / F.col("uniques")).alias("d"), "avg_size").withColumn("f", overhead.factor(F.col("avg_size")))


@query("m32_net_outside", UNITS_SQL + "select d, avg_size, round(d / (1 + f), 6) as net, round(1 - 1 / (1 + f), 6) as loss from f")
def m32(spark, d):
    net = overhead.net_outside(F.col("d"), F.col("f"))
    return units(spark, d).select("d", "avg_size", F.round(net, 6).alias("net"), F.round(1 - net / F.col("d"), 6).alias("loss"))


@query("m33_net_closed_form", UNITS_SQL + "select d, avg_size, round(d / (1 + f * (1 + d)), 6) as net, round(d, 6) as back from f")
def m33c(spark, d):
    net = overhead.net_inside(F.col("d"), F.col("f"))
    return units(spark, d).select("d", "avg_size", F.round(net, 6).alias("net"), F.round(overhead.raw_from_net(net, F.col("f")), 6).alias("back"))


@query("m33_net_inside", SQL + "select system_id, refs, uniques, logical_bytes, unique_bytes, round(dd, 6) as raw, round(dd / (1 + f * (1 + dd)), 6) as net from (select *, logical_bytes / unique_bytes as dd, 30.0::double * refs / logical_bytes as f from (select system_id, sum(refs)::bigint as refs, count(*) as uniques, sum(b)::bigint as logical_bytes, sum(one)::bigint as unique_bytes from (select system_id, fp, count(*) as refs, sum(size) as b, min(size) as one from recipe_part group by all) group by 1))")
def m33(spark, d):
    """Net dedup per system, f from its mean chunk size."""
    r = dedup.by_system(T.recipe_lines(spark, d))
    raw, f = F.col("logical_bytes") / F.col("unique_bytes"), overhead.factor(F.col("logical_bytes") / F.col("refs"))
    return r.select("system_id", "refs", "uniques", "logical_bytes", "unique_bytes", F.round(raw, 6).alias("raw"), F.round(overhead.net_inside(raw, f), 6).alias("net"))


@query("m33a_net_measured", SQL + "select refs, uniques, l as logical_bytes, u as unique_bytes, round(l / u, 6) as ratio, (30 * (uniques + refs))::bigint as overhead_bytes, round(l / (u + 30 * (uniques + refs)), 6) as net from (select sum(n)::bigint as refs, count(*) as uniques, sum(b)::bigint as l, sum(one)::bigint as u from (select fp, count(*) as n, sum(size) as b, min(size) as one from recipe_part group by 1))")
def m33a(spark, d):
    return dedup.net_measured(T.recipe_lines(spark, d))


@query("m34_breakeven", UNITS_SQL + "select d, avg_size, case when 1 + f - f * d > 0 then round(d * (1 + 2 * f) / (1 + f - f * d), 6) end as breakeven, case when 1 + f - 3 * f * d > 0 then round(d * (1 + 4 * f) / (1 + f - 3 * f * d), 6) end as breakeven_r4, round((1 + f) / f, 6) as pole from f")
def m34(spark, d):
    c = (F.col("d"), F.col("f"))
    return units(spark, d).select("d", "avg_size", F.round(overhead.breakeven(*c), 6).alias("breakeven"), F.round(overhead.breakeven(*c, r=4.0), 6).alias("breakeven_r4"), F.round(overhead.breakeven_limit(F.col("f")), 6).alias("pole"))


@query("m57_index_bytes", SQL + "select count(distinct fp) as uniques, count(distinct fp) * 30 as index_bytes from recipe_part")
def m57(spark, d):
    return dedup.index_bytes(T.recipe_lines(spark, d))


@query("b01_primary_files", SQL + "select system, file_id, dir, size_bytes, kind from primaries")
def b01(spark, d):
    return T.primary_files(spark, d)


@query("b12_native_by_dataset", ratio_sql("dataset"))
def b12(spark, d):
    return dedup.ratio(T.recipe_lines(spark, d), ("dataset",))


CLASSES = "(select 'backup' as class, system_id::varchar as system, dir, size_bytes from files union all select 'primary', system, dir, size_bytes from primaries where kind = 'pages')"


def classes(spark, d) -> DataFrame:
    backup = T.fleet_files(spark, d).select(F.lit("backup").alias("class"), F.col("system_id").cast("string").alias("system"), "dir", "size_bytes")
    return backup.unionByName(T.primary_files(spark, d).where("kind = 'pages'").select(F.lit("primary").alias("class"), "system", "dir", "size_bytes"))


@query("w01_file_size", SQL + hist_sql(CLASSES, "size_bytes", "size_bytes", "class"))
def w01(spark, d):
    return fleet.file_size(classes(spark, d), ("class",))


@query("w02_file_count", SQL + hist_sql(f"(select class, system, count(*) as n from {CLASSES} group by all)", "n", by="class"))
def w02(spark, d):
    return fleet.file_count(classes(spark, d), "system", ("class",))


@query("w03_dir_count", SQL + hist_sql(f"(select class, system, count(distinct dir) as n from {CLASSES} group by all)", "n", by="class"))
def w03(spark, d):
    return fleet.dir_count(classes(spark, d), "system", ("class",))


@query("w04_files_per_dir", SQL + hist_sql(f"(select class, system, count(*) / count(distinct dir) as n from {CLASSES} group by all)", "n", by="class"))
def w04(spark, d):
    return fleet.files_per_dir(classes(spark, d), "system", ("class",))


@query("w05_file_age", SQL + hist_sql(f"(select date_diff('day', mtime::date, date '{AS_OF}') as age_days, size_bytes from files)", "age_days", "size_bytes"))
def w05(spark, d):
    return fleet.file_age(T.fleet_files(spark, d), F.lit(AS_OF).cast("date"))


@query("w06_churn", f"select count(churn) as weeks, round(avg(churn), 6) as mean, round(quantile_cont(churn, 0.5), 6) as median from ({churn_sql('freed')})")
def w06(spark, d):
    c = fleet.weekly_churn(T.reports(spark, d))
    return c.agg(F.count("churn").alias("weeks"), F.round(F.avg("churn"), 6).alias("mean"), F.round(F.percentile("churn", F.lit(0.5)), 6).alias("median"))


@query("w07_write_share", SQL + "select count(*) as systems, round(avg((w >= 0.9)::int), 6) as mostly_writing, round(avg((w < 0.5)::int), 6) as mostly_reading from (select round(sum(written) / nullif(sum(written) + sum(\"read\"), 0)::double, 6) as w from reports group by system_id) where w is not null")
def w07(spark, d):
    w = fleet.write_ratio(T.reports(spark, d)).where("write_share is not null")
    mean = lambda c: F.round(F.avg(c.cast("int")), 6)
    return w.agg(F.count("*").alias("systems"), mean(F.col("write_share") >= 0.9).alias("mostly_writing"), mean(F.col("write_share") < 0.5).alias("mostly_reading"))


@query("w08_replication", SQL + "select count(*) as systems, round(avg(r), 6) as mean_share, count(*) filter (r > 1) as above_all from (select round(sum(replicated) / nullif(sum(written), 0)::double, 6) as r from reports where \"day\" > date '2024-01-21' and \"day\" <= date '2024-01-28' group by system_id having sum(replicated) > 0)")
def w08(spark, d):
    r = fleet.replication(T.reports(spark, d), "2024-01-28")
    return r.agg(F.count("*").alias("systems"), F.round(F.avg("replicated_share"), 6).alias("mean_share"), F.count_if(F.col("replicated_share") > 1).alias("above_all"))


@query("w09_fullness", SYSTEMS_SQL + hist_sql("(select least(1.0::double, used / capacity) as f from systems)", "f", kind="width"))
def w09(spark, d):
    return fleet.fullness(systems(spark, d))


@query("w10_dedup_dist", SQL + hist_sql("(select system_id, sum(b) / sum(one) as r from (select system_id, fp, sum(size) as b, min(size) as one from recipe_part group by all) group by 1)", "r"))
def w10(spark, d):
    r = dedup.by_system(T.recipe_lines(spark, d)).withColumn("r", F.col("logical_bytes") / F.col("unique_bytes"))
    return distributions.hist_cdf(r, "r")


@query("w13_overhead", SQL + "select raw, round(raw / (1 + f * (1 + raw)), 6) as inside, round(raw / (1 + f), 6) as outside, round(raw * (1 + 2 * f) / (1 + f - f * raw), 6) as breakeven from (select l / u as raw, 30.0::double * n / l as f from (select sum(n) as n, sum(b) as l, sum(one) as u from (select fp, count(*) as n, sum(size) as b, min(size) as one from recipe_part group by 1)))")
def w13(spark, d):
    raw, f = F.col("raw"), F.col("f")
    r = dedup.ratio(T.recipe_lines(spark, d)).select((F.col("logical_bytes") / F.col("unique_bytes")).alias("raw"), overhead.factor(F.col("logical_bytes") / F.col("refs")).alias("f"))
    return r.select("raw", F.round(overhead.net_inside(raw, f), 6).alias("inside"), F.round(overhead.net_outside(raw, f), 6).alias("outside"), F.round(overhead.breakeven(raw, f), 6).alias("breakeven"))


@query("w20_region_rollup", SYSTEMS_SQL + "select region, nation, segment, (grouping(region) * 4 + grouping(nation) * 2 + grouping(segment))::bigint as level, sum(l)::bigint as logical_bytes, sum(u)::bigint as unique_bytes, round(sum(l) / sum(u), 6) as ratio from (select region, nation, segment, fp, sum(size) as l, min(size) as u from recipe_part join systems using (system_id) group by all) group by rollup(region, nation, segment)")
def w20(spark, d):
    r = T.recipe_lines(spark, d).join(systems(spark, d).select("system_id", "region", "nation", "segment"), "system_id")
    chunks = r.groupBy("region", "nation", "segment", "fp").agg(F.sum("size").alias("l"), F.min("size").alias("u"))
    return chunks.rollup("region", "nation", "segment").agg(F.grouping_id().alias("level"), F.sum("l").alias("logical_bytes"), F.sum("u").cast("long").alias("unique_bytes"), F.round(F.sum("l") / F.sum("u"), 6).alias("ratio"))


@query("w23_weekly_overlap", SQL + ", wk as (select distinct date_trunc('week', mtime)::date as week, fp from recipe_part) select a.week::varchar as week, count(*) as chunks, count(b.fp) as again, round(count(b.fp) / count(*), 6) as overlap from wk a left join wk b on b.fp = a.fp and b.week = a.week + 7 group by 1")
def w23(spark, d):
    wk = T.recipe_lines(spark, d).select(F.date_trunc("week", "mtime").cast("date").alias("week"), "fp").distinct()
    nxt = wk.select(F.date_sub("week", 7).alias("week"), "fp", F.lit(1).alias("hit"))
    return wk.join(nxt, ["week", "fp"], "left").groupBy(F.col("week").cast("string").alias("week")).agg(F.count("*").alias("chunks"), F.count("hit").alias("again"), F.round(F.count("hit") / F.count("*"), 6).alias("overlap"))


@query("w24_ingest", SQL + "select year::int as year, round(kb * pow(2.0, year / 2), 3) as weekly_kb, round(kb * pow(2.0, year / 2) / 10, 3) as weekly_kb_dedup from (select avg(kb) as kb from (select sum(written) as kb from reports group by date_trunc('week', \"day\"))), range(0, 7) t(year)")
def w24(spark, d):
    return fleet.ingest_projection(T.reports(spark, d))
