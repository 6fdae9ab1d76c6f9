"""Registered queries of chunking, merging, layouts and caches."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from stowage.functions import surface
from stowage.operators import accuracy, backups, cache, chunking, compress, dedup, distributions, fleet, layout, mchunk, overhead, traces
from stowage.plans.durable import written
from stowage.plans.registry import query
from stowage.plans.rules import BROADCAST_BYTES, choose_join, plan_bytes
from stowage.plans.study_fleet import INTERVALS, trace
from stowage.sources import tables as T
from stowage.sources.tables import SQL

#: Chunk sizes of the stand-in series: an eighth of 1 KB and 8 KB.
SUB, NATIVE, REGION, CONTAINER = 128, 1024, 4096, 32768
SIZES = [1, 2, 4, 8, 16, 32, 64]
TARGET = 32768


# Merging base chunks into coarser units


#: What the chosen break point of each variant maximises, as SQL over the candidates p of a start s.
SELECTIONS = {"max_fp": "p.fp desc, p.e", "min_fp": "p.fp, p.e", "max_hash": "sha1(p.fp) desc, p.e", "last": "p.e desc"}


def merge_sql(target: int = TARGET, select: str = "max_fp", candidates: str = "inclusive", prefix: str = SQL, source: str = "recipe_part", name: str = "merged") -> str:
    """A WITH list that ends in the units merged from ``source``, as ``name``."""
    low, high = target // 2, target + target // 2
    n, near = name, f"p.e between s.a0 + {low} and s.a0 + {high}"
    beyond = f"min(p.e) filter (p.e >= s.a0 + {low}) as beyond"
    best = f"first(p.e order by {SELECTIONS.get(select, SELECTIONS['max_fp'])}) filter ({near}) as best"
    choice = f"case when last - a0 < {low} then last else coalesce(best, beyond, last) end"
    if select == "closest_to_target":
        inner, outer = f"max(p.e) filter (p.e between s.a0 + {low} and s.a0 + {target})", f"min(p.e) filter (p.e between s.a0 + {target} and s.a0 + {high})"
        best = f"case when {outer} is null or (s.a0 + {target} - {inner} <= {outer} - s.a0 - {target}) then {inner} else {outer} end as best"
    if candidates == "exclusive":
        best, choice = f"list(p.fp || lpad((9999999999 - p.e)::varchar, 10, '0') || '.' || p.e order by p.fp desc, p.e) filter (p.e <= s.a0 + {high}) as options", "coalesce(best, beyond, last)"
    extra = f", {n}_ptr as (select *, split_part(top, '.', 2)::bigint as best from (select *, (select max(x) from (select unnest(options) as x) where split_part(x, '.', 2)::bigint > beyond) as top from {n}_ptr0))" if candidates == "exclusive" else f", {n}_ptr as (select * from {n}_ptr0)"
    return prefix + f""", {n}_pts as (select file_id, fp, size, "offset" + size as e from {source}
), {n}_starts as (select file_id, e as a0 from {n}_pts union all select distinct file_id, 0 as a0 from {n}_pts
), {n}_lasts as (select file_id, max(e) as last from {n}_pts group by 1
), {n}_ptr0 as (
  select s.file_id, s.a0, last, {best}, {beyond}
  from {n}_starts s join {n}_lasts using (file_id) left join {n}_pts p on p.file_id = s.file_id and p.e > s.a0 where s.a0 < last group by 1, 2, 3
){extra}, {n}_nxt as materialized (select file_id, a0, {choice} as n from {n}_ptr
), {n}_rec as (select * from (with recursive w(file_id, a0) as (select distinct file_id, 0::bigint from {n}_pts union all select w.file_id, x.n from w join {n}_nxt x on x.file_id = w.file_id and x.a0 = w.a0) select * from w)
), {n}_cuts as (select x.file_id, x.a0 as s, x.n as e from {n}_rec r join {n}_nxt x on x.file_id = r.file_id and x.a0 = r.a0
), {n} as (select c.file_id, c.s as start, c.e as "end", sum(size)::bigint as size, count(*) as n_members, sha1(string_agg(fp, '' order by p.e)) as fp from {n}_cuts c join {n}_pts p on p.file_id = c.file_id and p.e > c.s and p.e <= c.e group by all)
"""


def _ratio_of(source: str) -> str:
    return f"(select sum(n)::bigint as refs, count(*) as uniques, sum(b)::bigint as logical_bytes, sum(one)::bigint as unique_bytes from (select fp, count(*) as n, sum(size) as b, min(size) as one from {source} group by 1))"


@query("m38_mchunk", merge_sql() + 'select file_id, start, "end", size, n_members, fp from merged')
def m38(spark, d):
    return mchunk.merge(T.recipe_lines(spark, d), TARGET).select("file_id", "start", "end", "size", "n_members", "fp")


def _variant(**options):
    def run(spark, d):
        units = mchunk.merge(T.recipe_lines(spark, d), TARGET, **options)
        r = dedup.ratio(units)
        return r.select(F.lit(str(options)).alias("variant"), "refs", "uniques", "logical_bytes", F.round(F.col("logical_bytes") / F.col("refs"), 3).alias("avg_size"), "ratio")

    return run


for _name, _options in {"exclusive": {"candidates": "exclusive"}, "min_fp": {"select": "min_fp"}, "max_hash": {"select": "max_hash"}, "last": {"select": "last"}, "closest": {"select": "closest_to_target"}}.items():
    _text = str(_options).replace("'", "''")
    query(f"m38a_{_name}", merge_sql(**_options) + f"select '{_text}' as variant, refs, uniques, logical_bytes, round(logical_bytes / refs, 3) as avg_size, round(logical_bytes / unique_bytes, 6) as ratio from {_ratio_of('merged')}")(_variant(**_options))


@query("b14_fixed_count", SQL + "select file_id, pos // 3 as pos, sum(size)::bigint as size, count(*) as n_members, sha1(string_agg(fp, '' order by pos)) as fp from recipe_part group by file_id, pos // 3")
def b14(spark, d):
    return mchunk.merge_fixed_count(T.recipe_lines(spark, d), 3).select("file_id", "pos", "size", "n_members", "fp")


@query("m39_unit_sweep", merge_sql() + "select sum(n)::bigint as refs, count(*) as uniques, sum(b)::bigint as logical_bytes, sum(one)::bigint as unique_bytes, round(sum(b) / sum(one), 6) as ratio, (30 * (count(*) + sum(n)))::bigint as overhead_bytes, round(sum(b) / (sum(one) + 30 * (count(*) + sum(n))), 6) as net from (select fp, count(*) as n, sum(size) as b, min(size) as one from merged group by 1)")
def m39(spark, d):
    return dedup.net_measured(mchunk.merge(T.recipe_lines(spark, d), TARGET))


def database_sweep(spark, d) -> DataFrame:
    """The order lines at every power of two from 1 KB to 1 MB; they have no sub-chunks, so units below 8 KB only join smaller chunks."""
    return accuracy.native_sweep(T.line_chunks(spark, d), [1024 << i for i in range(11)], 8192, tuple(T.LINE_KEYS))


@query("m39_all_units")
def m39_all(spark, d):
    return database_sweep(spark, d)


_SIZED = merge_sql(65536, prefix=merge_sql(32768, prefix=merge_sql(16384, name="u16384"), name="u32768").rstrip(), name="u65536")


@query("m35_compare_units", _SIZED + ", sized as (" + " union all ".join(f"select {u} as unit, refs, logical_bytes, unique_bytes from {_ratio_of(name)}" for u, name in ((8192, "recipe_part"), (16384, "u16384"), (32768, "u32768"), (65536, "u65536"))) + "), raws as (select unit, round(logical_bytes / unique_bytes, 6) as raw, 30.0::double / (logical_bytes / refs) as f from sized), spaced as (select unit, raw, round(1 / raw + f * (1 + 1 / raw), 6) as space_share from raws) select 'database' as dataset, unit, raw, space_share, lag(space_share) over (order by unit) <= space_share as halving_pays from spaced")
def m35(spark, d):
    base = T.recipe_lines(spark, d)
    sized = []
    for unit, rows in ((8192, base), *((u, mchunk.merge(base, u)) for u in (16384, 32768, 65536))):
        r = dedup.ratio(rows)
        sized.append(r.select(F.lit("database").alias("dataset"), F.lit(unit).alias("unit"), (F.col("logical_bytes") / F.col("refs")).alias("avg_size"), F.col("ratio").alias("raw")))
    return overhead.compare_units(reduce(DataFrame.unionByName, sized))


# Layouts and caches on the relational recipe


def located(spark, d) -> DataFrame:
    """The numbered trace with first_ref, interval and the snapshot's containers."""
    t = traces.intervals(traces.mark_first(trace(spark, d)), 10)
    return layout.from_snapshot(t, T.chunks_part(spark, d))


LOCATED = SQL + INTERVALS + ", located as (select cut.*, container_id, region_id from cut left join (select fp, container_id, region_id from chunks) using (fp))"


@query("m41_pristine_cut", SQL + f", p as (select fp, size, row_number() over (order by seq) - 1 as slot, (sum(size) over (order by seq) - size)::bigint as s from flagged where first_ref) select fp, size, slot, s // {CONTAINER * 4} as container_id, s // {REGION * 4} as region_id from p")
def m41(spark, d):
    return layout.pristine(traces.mark_first(trace(spark, d)), CONTAINER * 4, REGION * 4)


def _fit_sql(cap: int) -> str:
    """Next fit as a recursion over the slots: (container, room left) after each chunk."""
    return f"(with recursive w(slot, n, room) as (select slot, 0::bigint, greatest({cap}, size) - size from p where slot = 0 union all select p.slot, case when p.size > w.room then w.n + 1 else w.n end, case when p.size > w.room then greatest({cap}, p.size) else w.room end - p.size from w join p on p.slot = w.slot + 1) select slot, n from w)"


@query("m41_pristine_next_fit", SQL + ", p as materialized (select fp, size, row_number() over (order by seq) - 1 as slot from flagged where first_ref) select fp, size, slot, c.n as container_id, r.n as region_id from p join " + _fit_sql(CONTAINER * 4) + " c using (slot) join " + _fit_sql(REGION * 4) + " r using (slot)")
def m41n(spark, d):
    return layout.pristine(traces.mark_first(trace(spark, d)), CONTAINER * 4, REGION * 4, "next_fit")


@query("m42_snapshot", LOCATED + " select seq, fp, container_id, region_id from located")
def m42(spark, d):
    return located(spark, d).select("seq", "fp", "container_id", "region_id")


@query("m43_live_share", LOCATED + " select container_id, sum(size)::bigint as bytes, coalesce(sum(size) filter (live), 0)::bigint as live_bytes, round(coalesce(sum(size) filter (live), 0) / sum(size), 6) as live_share from (select chunks.*, fp in (select fp from cut where \"interval\" >= 7) as live from chunks) group by 1")
def m43(spark, d):
    live = located(spark, d).where("interval >= 7")
    return layout.live_share(T.chunks_part(spark, d), live)


#: Layout of the first appearances, the chunks that stay alive, and one cleaning round.
PACKED = LOCATED + f""", p as (select fp, size, row_number() over (order by seq) - 1 as slot, (sum(size) over (order by seq) - size)::bigint as s from flagged where first_ref
), packed as (select fp, size, slot, s // {CONTAINER * 4} as container_id, s // {REGION * 4} as region_id from p
)"""
CLEANED = PACKED + f""", live as (select distinct fp from cut where "interval" >= 7
), shares as (select container_id, round(coalesce(sum(size) filter (fp in (select fp from live)), 0) / sum(size), 6) as share from packed group by 1
), kept as (select packed.*, share from packed join live using (fp) join shares using (container_id)
), tops as (select max(container_id) + 1 as c0, max(region_id) + 1 as r0, max(slot) + 1 as s0 from packed
), moved as (select fp, size, row_number() over (order by slot) - 1 as k, (sum(size) over (order by slot) - size)::bigint as s from kept where share < 0.9
), cleaned as (select fp, size, slot, container_id, region_id from kept where share >= 0.9 union all select fp, size, s0 + k, c0 + s // {CONTAINER * 4}, r0 + s // {REGION * 4} from moved, tops)"""


@query("m43_after_gc", CLEANED + " select fp, size, slot, container_id, region_id from cleaned")
def m43g(spark, d):
    t = located(spark, d)
    packed = layout.pristine(t, CONTAINER * 4, REGION * 4)
    return layout.after_gc(packed, t.where("interval >= 7"), 0.9, CONTAINER * 4, REGION * 4)


def _accesses_sql(unit: str, stream: str = "system_id", k: int = 1) -> str:
    return LOCATED + f""", acc as (select {stream} as stream, row_number() over (partition by {stream} order by seq) as pos, {unit} as unit, first_ref, "interval", "interval" = (select max("interval") from located z where z.{stream} = located.{stream}) as last from located where ('0x' || md5({unit}::varchar)[1:8])::bigint % {k} = 0
), linked as (select *, coalesce(lag(pos) over (partition by stream, unit order by pos), 0) as prev from acc
), dist as (select i.*, case when prev > 0 then (select count(*) from linked j where j.stream = i.stream and j.pos > i.prev and j.pos < i.pos and j.prev <= i.prev) end as distance from linked i)
"""


@query("m48_reuse_distance", _accesses_sql("fp") + " select stream, pos, unit, prev, distance from dist")
def m48(spark, d):
    return cache.reuse_distance(cache.accesses(located(spark, d), "fp", "system_id")).select("stream", "pos", "unit", "prev", "distance")


@query("m48_reuse_distance_grid", _accesses_sql("fp") + " select stream, pos, unit, prev, distance from dist")
def m48g(spark, d):
    return cache.reuse_distance_grid(cache.accesses(located(spark, d), "fp", "system_id"), 64).select("stream", "pos", "unit", "prev", "distance")


def _curve_sql(unit: str, mode: str, stream: str = "system_id", k: int = 1, warm: bool = True) -> str:
    new = "first_ref" if mode == "write" else "false"
    sizes = ", ".join(f"({s})" for s in sorted({max(1, s // k) for s in SIZES}))
    return _accesses_sql(unit, stream, k) + f""", last as (select * from dist where {'last' if warm else 'true'}
), tried as (select *, {new} as new, coalesce(not {new} and distance < c, false) as hit from last, (values {sizes}) t(c)
), sums as (select stream, c as cache_units, count(*) as refs, count(*) filter (hit) as hits, count(*) filter (new) as new_misses, count(*) filter (distance is null or distance >= c) as unit_loads from tried group by all)
select stream, '{mode}' as mode, (cache_units * {k})::bigint as cache_units, refs, hits, refs - hits - new_misses as dup_misses, new_misses, unit_loads, round(hits / refs, 6) as hit_ratio, round(hits / nullif(refs - new_misses, 0), 6) as duplicates_identified from sums"""


@query("m44_write_lru", _curve_sql("fp", "write"))
def m44(spark, d):
    return cache.write_lru(located(spark, d), SIZES, "system_id")


@query("m45_write_locality", _curve_sql("container_id", "write"))
def m45(spark, d):
    return cache.write_locality(located(spark, d), SIZES, "system_id")


@query("m46_read_lru", _curve_sql("fp", "read"))
def m46(spark, d):
    return cache.read_lru(located(spark, d), SIZES, "system_id")


@query("m47_read_containers", _curve_sql("container_id", "read"))
def m47(spark, d):
    return cache.read_locality(located(spark, d), SIZES, "system_id")


@query("m47_read_regions", _curve_sql("region_id", "read"))
def m47r(spark, d):
    return cache.read_locality(located(spark, d), SIZES, "system_id", "region_id")


@query("m48a_replay_lru", _accesses_sql("fp") + " select stream, pos, coalesce(distance < 8, false) as hit from dist")
def m48a(spark, d):
    return cache.replay(cache.accesses(located(spark, d), "fp", "system_id"), 8).select("stream", "pos", "hit")


@query("b13_infinite", _accesses_sql("fp") + " select stream, pos, prev > 0 as hit from dist")
def b13(spark, d):
    return cache.replay(cache.accesses(located(spark, d), "fp", "system_id"), 0, "infinite").select("stream", "pos", "hit")


for _policy in ("fifo", "opt"):
    query(f"b13_{_policy}")(lambda spark, d, p=_policy: cache.replay(cache.accesses(located(spark, d), "fp", "system_id"), 8, p).groupBy("stream").agg(F.count("*").alias("refs"), F.sum(F.col("hit").cast("long")).alias("hits")))


@query("m52_ceiling", LOCATED + ", last as (select located.* from located join (select system_id, max(\"interval\") as \"interval\" from located group by 1) using (system_id, \"interval\")) select system_id, count(*) as refs, count(*) filter (first_ref) as uniques, round(1 - count(*) filter (first_ref) / count(*), 6) as ceiling from last group by 1")
def m52(spark, d):
    return cache.ceiling(located(spark, d), "system_id")


@query("m53_fragmentation", LOCATED + """, m as (select system_id, container_id, size, lag(container_id) over (partition by system_id order by seq) as b from located)
select system_id, count(*) as refs, round(count(distinct container_id) / (sum(size) / 1048576), 6) as units_per_mb, round(count(*) / sum((b is null or b <> container_id)::int), 6) as run_length, round(count(*) filter (abs(container_id - b) <= 1) / nullif(count(b), 0), 6) as locality from m group by 1""")
def m53(spark, d):
    f = layout.fragmentation(located(spark, d), "system_id")
    return f.withColumn("locality", F.when(F.col("refs") > 1, F.col("locality")))


@query("m49_no_warm_up", _curve_sql("fp", "write", warm=False))
def m49(spark, d):
    """The same curve over the whole trace, with nothing left out as warm-up."""
    return cache.write_lru(located(spark, d), SIZES, "system_id", warm="none")


@query("m53_read_amplification", f"select *, round(unit_loads * {CONTAINER * 4} / (refs * 8192), 6) as read_amplification from ({_curve_sql('container_id', 'read')})")
def m53a(spark, d):
    return cache.loads(cache.read_locality(located(spark, d), SIZES, "system_id"), CONTAINER * 4)


@query("m54_sweep_sizes", SQL + "select (32 * pow(2, i))::bigint as cache_bytes, (32 * pow(2, i))::bigint // 30 as cache_units from (select 30 * count(distinct fp) as stored from recipe_part), range(0, 58) t(i) where 32 * pow(2, i) <= stored")
def m54(spark, d):
    """Sizes of a cache of fingerprints, up to the memory that all of the order lines' take."""
    return cache.sweep_sizes(spark, cache.unit_bytes("write", "fp"), 32, dedup.index_bytes(T.recipe_lines(spark, d)).first()["index_bytes"])


@query("m55_size_for", f"with c as ({_curve_sql('fp', 'read')}), b as (select stream, max(hit_ratio) as best from c group by 1) select stream, min(cache_units) as cache_units, max(best) as best from c join b using (stream) where hit_ratio >= best * 0.9 group by 1")
def m55(spark, d):
    return cache.size_for(cache.read_lru(located(spark, d), SIZES, "system_id"), 0.9)


_NEED = "select stream, min(cache_units) as cache_units from (select *, max(hit_ratio) over (partition by stream) as best from ({curve})) where hit_ratio >= best * 0.9 group by 1"


@query("m56_per_stream", "select stream, cache_units, (cache_units * 30)::bigint as memory_bytes, (sum(cache_units * 30) over ())::bigint as all_streams from (" + _NEED.format(curve=_curve_sql("fp", "write")) + ")")
def m56(spark, d):
    """Memory of fingerprints that each concurrent stream needs for 90 percent of its best, and of all together."""
    need = cache.size_for(cache.write_lru(located(spark, d), SIZES, "system_id"), 0.9).select("stream", "cache_units", (F.col("cache_units") * cache.FINGERPRINT_BYTES).alias("memory_bytes"))
    need = written(need, "memory")
    return need.crossJoin(F.broadcast(need.agg(F.sum("memory_bytes").alias("all_streams"))))


@query("m50_sampled", _curve_sql("fp", "read", "system_id", 8))
def m50(spark, d):
    return cache.read_lru(located(spark, d), SIZES, "system_id", k=8)


@query("b16_sampled_index")
def b16(spark, d):
    return cache.sampled_index(located(spark, d), 4, 16)


# Content: chunkers and series


def document_files(spark, d) -> DataFrame:
    return T.table(spark, d, "documents").select(F.col("source").alias("dataset"), F.col("doc_id").alias("file_id"), F.col("text").alias("content"))


@query("b03_fixed", "select doc_id as file_id, i as pos, (i * 1024)::bigint as \"offset\", octet_length(x)::int as size, sha1(x) as fp from (select doc_id, i, array_slice(encode(text), i * 1024 + 1, least(i * 1024 + 1024, strlen(text))) as x from (select doc_id, text, unnest(range(0, (strlen(text) + 1023) // 1024)) as i from documents))")
def b03(spark, d):
    return chunking.fixed(document_files(spark, d).drop("dataset"), "content", 1024)


@query("m36_content_defined")
def m36(spark, d):
    rows = chunking.content_defined(document_files(spark, d), "content", NATIVE)
    return dedup.net_measured(rows, by=("dataset",))


@query("m36a_window_hash", "with w as (select doc_id, unnest(string_split(text, ' ')) as w, unnest(range(0, len(string_split(text, ' ')))) as i from documents), c as (select *, coalesce(sum((md5(w)[1] = '0')::int) over (partition by doc_id order by i rows between unbounded preceding and 1 preceding), 0)::bigint as pos from w), p as (select doc_id as file_id, pos, string_agg(w, ' ' order by i) as x from c group by 1, 2) select file_id, pos, strlen(x)::bigint as size, sha1(x) as fp from p")
def m36a(spark, d):
    return chunking.window_hash_words(document_files(spark, d).drop("dataset"), "content")


@query("m03_collect")
def m03(spark, d):
    recipe, chunks, subs = chunking.collect(document_files(spark, d), "content", NATIVE, SUB)
    count = lambda df, name: df.agg(F.count("*").alias("n"), F.sum("size").alias("bytes")).select(F.lit(name).alias("part"), "n", "bytes")
    return count(recipe, "recipe").unionByName(count(chunks, "chunks")).unionByName(count(subs, "subs"))


@query("m37_subchunks", "select doc_id as file_id, strlen(text)::bigint as bytes, strlen(text)::bigint as sub_bytes, true as inside from documents where strlen(text) > 0")
def m37(spark, d):
    """Per file: bytes of its chunks and of their sub-chunks, which stay inside them."""
    rows = chunking.content_defined(document_files(spark, d).drop("dataset"), "content", NATIVE, sub_avg=SUB)
    inside = F.aggregate("subs", F.lit(0).cast("long"), lambda a, x: a + x["size"])
    return rows.groupBy("file_id").agg(F.sum("size").alias("bytes"), F.sum(inside).alias("sub_bytes"), F.bool_and(inside == F.col("size")).alias("inside"))


@query("m36_chunks_cover", f"select doc_id as file_id, strlen(text)::bigint as bytes, true as bounded from documents where strlen(text) > 0")
def m36c(spark, d):
    """Per file: chunks are consecutive, and all but the last between half and one and a half of the target."""
    rows = chunking.content_defined(document_files(spark, d).drop("dataset"), "content", NATIVE)
    sound = (F.col("size") <= NATIVE + NATIVE // 2) & ((F.col("size") >= NATIVE // 2) | (F.col("offset") + F.col("size") == F.col("total")))
    total = rows.groupBy("file_id").agg(F.sum("size").alias("total"))
    return rows.join(total, "file_id").groupBy("file_id").agg(F.sum("size").alias("bytes"), F.bool_and(sound).alias("bounded"))


def series(spark, d, generations: int = 5, edit_pct: int = 10, ordered: bool = True) -> DataFrame:
    """Backups of every source of ``documents`` and of ``conversations``, in parts."""
    docs = T.table(spark, d, "documents").select(F.col("source").alias("dataset"), F.col("doc_id").alias("member"), "text")
    return backups.parts(docs.unionByName(backups.conversation_members(spark, d)), generations, edit_pct, ordered=ordered).drop("member")


def native_recipe(files: DataFrame, sub_avg: int | None = None) -> DataFrame:
    """Chunks of backup files in parts, with sub-chunks if asked for, written once."""
    return written(chunking.content_defined(files, "content", NATIVE, sub_avg=sub_avg, group="dataset"), "recipe")


def recipes(files: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Native and sub-chunk recipes of backup files, in file order."""
    rows = native_recipe(files, SUB)
    # Offsets of sub-chunks: their parent's, and the sizes before them inside it (a handful).
    before = F.aggregate(F.slice("subs", 1, F.col("sub")), F.lit(0).cast("long"), lambda a, x: a + x["size"])
    subs = rows.select("dataset", "file_id", "mtime", F.col("pos").alias("parent_pos"), F.col("offset").alias("parent_offset"), "subs", F.posexplode("subs").alias("sub", "s"))
    subs = subs.select("dataset", "file_id", "mtime", (F.col("parent_pos") * 1_000_000 + F.col("sub")).alias("pos"), "parent_pos", (F.col("parent_offset") + before).alias("offset"), F.col("s.size").alias("size"), F.col("s.fp").alias("fp"))
    return rows.drop("subs"), subs


@query("m40_reconstruction")
def m40(spark, d):
    return accuracy.reconstruction(series(spark, d), [256, 512, 2048, 4096, 8192], SUB, NATIVE, "dataset")


@query("w14_reconstruction")
def w14(spark, d):
    """Errors of merging at each target over the datasets of documents, and of conversations: mean, largest, and how many come out lower."""
    kind = F.when(F.col("dataset") == "email", "email").otherwise("documents").alias("kind")
    errors = m40(spark, d).groupBy(kind, "target_bytes")
    size = lambda c: (F.round(F.avg(c), 6).alias(f"{c}_mean"), F.round(F.max(F.abs(F.col(c))), 6).alias(f"{c}_worst"))
    return errors.agg(F.count("*").alias("datasets"), *size("d_dedup"), *size("d_avg"), F.count_if(F.col("d_dedup") < 0).alias("lower"))


@query("w15_unit_sweep")
def w15(spark, d):
    return accuracy.series_sweep(series(spark, d), [SUB << i for i in range(11)], SUB, NATIVE, "dataset").unionByName(database_sweep(spark, d))


@query("w19_gain")
def w19(spark, d):
    """Raw and net gain of the smallest halving."""
    native, subs = recipes(series(spark, d))
    return accuracy.unit_sweep(native, subs, [SUB, 2 * SUB], SUB, NATIVE).where(F.col("target_bytes") == SUB)


@query("w22_edit_spacing")
def w22(spark, d):
    parts = []
    for pct in (0, 5, 10, 40, 100):
        native, subs = recipes(series(spark, d, 3, pct))
        parts.append(accuracy.unit_sweep(native, subs, [SUB, NATIVE, 4 * NATIVE], SUB, NATIVE).withColumn("edit_pct", F.lit(pct)))
    return reduce(DataFrame.unionByName, parts)


@query("m38_within_parent")
def m38w(spark, d):
    """Merging inside native chunks only, against merging across their edges."""
    _, subs = recipes(series(spark, d, 3))
    size = lambda rows, name: dedup.net_measured(rows).select(F.lit(name).alias("variant"), "refs", "ratio", "net")
    return size(mchunk.merge(subs, 512), "across").unionByName(size(mchunk.merge(subs, 512, within_parent=True), "within"))


@query("b15_adaptive")
def b15(spark, d):
    native, subs = recipes(series(spark, d, 3))
    large = traces.number(mchunk.merge(native, 4096), ("file_id", "dataset", "pos"))
    small = traces.number(mchunk.merge(subs, 512), ("file_id", "dataset", "pos"))
    size = lambda rows, name: dedup.net_measured(rows).select(F.lit(name).alias("variant"), "refs", "logical_bytes", "ratio", "net")
    return size(mchunk.adaptive(native, small, large), "adaptive").unionByName(size(small, "small")).unionByName(size(large, "large"))


def series_trace(spark, d, policy: str = "cut") -> DataFrame:
    """The native trace of the series with intervals per generation and pristine locations."""
    native = native_recipe(series(spark, d)).drop("subs")
    t = traces.mark_first(traces.concat(native, ("mtime", "dataset", "file_id", "pos"))).withColumn("interval", F.col("file_id"))
    packed = layout.pristine(t, CONTAINER, REGION, policy)
    return written(layout.from_snapshot(t, packed), "trace")


UNITS = [1, 4, 16, 64, 256, 1024, 4096]


def with_bytes(curves: DataFrame, mode: str) -> DataFrame:
    """Adds cache_bytes: fingerprints of the unit's chunks on writes, data on reads."""
    size = {u: cache.unit_bytes(mode, name, CONTAINER // NATIVE, CONTAINER, REGION, NATIVE) for u, name in (("chunk", "fp"), ("region", "region_id"), ("container", "container_id"))}
    of_unit = reduce(lambda c, kv: c.when(F.col("unit") == kv[0], kv[1]), size.items(), F)
    return curves.withColumn("cache_bytes", F.col("cache_units") * of_unit)


def cropped(curves: DataFrame) -> DataFrame:
    """Only cache sizes that every unit's curve of a dataset spans."""
    ends = curves.groupBy("stream", "unit").agg(F.min("cache_bytes").alias("a"), F.max("cache_bytes").alias("b")).groupBy("stream").agg(F.max("a").alias("_low"), F.min("b").alias("_high"))
    return curves.join(ends, "stream").where(F.col("cache_bytes").between(F.col("_low"), F.col("_high"))).drop("_low", "_high")


@query("w16_write_cache")
def w16(spark, d):
    """Write hits of every dataset's last backup, chunks against containers, by memory of fingerprints."""
    t = series_trace(spark, d)
    both = cache.write_lru(t, UNITS).withColumn("unit", F.lit("chunk")).unionByName(cache.write_locality(t, UNITS).withColumn("unit", F.lit("container")))
    return with_bytes(both, "write")


@query("w16_common_sizes")
def w16_common(spark, d):
    """The write curves over the cache sizes in bytes that both kinds of unit span."""
    return cropped(written(w16(spark, d), "curves"))


@query("w17_read_cache")
def w17(spark, d):
    """Reads of the last backup of every dataset: chunks, regions and containers, pristine and after cleaning."""
    t = series_trace(spark, d)
    packed = t.groupBy("fp").agg(F.first("size").alias("size"), F.min("seq").alias("slot"), F.first("container_id").alias("container_id"), F.first("region_id").alias("region_id"))
    cleaned = layout.from_snapshot(t, written(layout.after_gc(packed, t.where("interval >= 3"), 0.9, CONTAINER, REGION), "layout")).where("interval >= 3")
    parts = [cache.read_lru(t, UNITS).withColumn("unit", F.lit("chunk")).withColumn("layout", F.lit("any"))]
    for name, rows in (("pristine", t), ("cleaned", cleaned)):
        parts += [cache.read_locality(rows, UNITS, "dataset", u).withColumn("unit", F.lit(u.removesuffix("_id"))).withColumn("layout", F.lit(name)) for u in ("region_id", "container_id")]
    return with_bytes(reduce(DataFrame.unionByName, parts), "read")


def gap(curves: DataFrame, small: str, large: str) -> DataFrame:
    """Per dataset: cache bytes of two units for 90 percent of the dataset's best ratio, and their distance in orders of magnitude (null: never reached)."""
    best = curves.groupBy("stream").agg(F.max("hit_ratio").alias("best"))
    enough = curves.join(best, "stream").where(F.col("hit_ratio") >= F.col("best") * 0.9)
    need = best.select("stream", "best")
    for u in (small, large):
        need = need.join(enough.where(F.col("unit") == u).groupBy("stream").agg(F.min("cache_bytes").alias(f"{u}_bytes")), "stream", "left")
    return need.withColumn("orders", F.round(F.log10(F.col(f"{large}_bytes") / F.col(f"{small}_bytes")), 6))


@query("w16_gap")
def w16_gap(spark, d):
    return gap(written(w16(spark, d), "curves"), "container", "chunk")


@query("w17_gap")
def w17_gap(spark, d):
    return gap(written(w17(spark, d).where("layout in ('any', 'pristine')"), "curves"), "container", "chunk")


@query("w18_sampling")
def w18(spark, d):
    """Curves of one unit in k against all, per dataset."""
    t = series_trace(spark, d)
    exact = written(cache.read_lru(t, UNITS), "exact")
    parts = [accuracy.sampling(exact, cache.read_lru(t, UNITS, k=k)).withColumn("k", F.lit(k)) for k in (1, 2, 4, 8, 16)]
    return reduce(DataFrame.unionByName, parts)


def _fragments_sql(source: str, layout_name: str, trace_name: str) -> str:
    return f"select dataset, count(*) as refs, round(count(distinct container_id) / (sum(size) / 1048576), 6) as units_per_mb, round(count(*) / sum((b is null or b <> container_id)::int), 6) as run_length, round(count(*) filter (abs(container_id - b) <= 1) / nullif(count(b), 0), 6) as locality, '{layout_name}' as layout from (select t.dataset, l.container_id, t.size, lag(l.container_id) over (partition by t.dataset order by t.seq) as b from {trace_name} t left join {source} l using (fp)) group by 1"


@query("b17_snapshot_vs_packed", PACKED + " " + _fragments_sql("chunks", "snapshot", "cut") + " union all " + _fragments_sql("packed", "packed", "cut"))
def b17(spark, d):
    t = located(spark, d)
    packed = layout.from_snapshot(t, layout.pristine(t, CONTAINER * 4, REGION * 4))
    part = lambda rows, name: layout.fragmentation(rows, "dataset").withColumn("layout", F.lit(name))
    return part(t, "snapshot").unionByName(part(packed, "packed"))


@query("b10_fragmented", CLEANED + ', late as (select * from cut where "interval" >= 7) ' + _fragments_sql("packed", "pristine", "late") + " union all " + _fragments_sql("cleaned", "cleaned", "late"))
def b10(spark, d):
    t = located(spark, d)
    packed = written(layout.pristine(t, CONTAINER * 4, REGION * 4), "layout")
    live = t.where("interval >= 7")
    cleaned = layout.from_snapshot(live, layout.after_gc(packed, live, 0.9, CONTAINER * 4, REGION * 4))
    part = lambda rows, name: layout.fragmentation(rows, "dataset").withColumn("layout", F.lit(name))
    return part(layout.from_snapshot(live, packed), "pristine").unionByName(part(cleaned, "cleaned"))


@query("w10_all_groupings")
def w10_all(spark, d):
    """Dedup of order lines per customer and supplier, of every series, and of its first generation alone."""
    lines, native = T.recipe_lines(spark, d), native_recipe(series(spark, d)).drop("subs")
    groups = {"customer": (lines, "system_id"), "supplier": (lines, "supplier_id"), "series": (native, "dataset"), "generation": (native.where("file_id = 0"), "dataset")}
    ratio = F.col("logical_bytes") / F.col("unique_bytes")
    parts = [dedup.by_system(rows, key).select(F.lit(name).alias("grouping"), ratio.alias("r")) for name, (rows, key) in groups.items()]
    return distributions.hist_cdf(reduce(DataFrame.unionByName, parts), "r", by=("grouping",))


#: The eight stand-ins as SQL: members (dataset, member, bytes).
MEMBERS_SQL = """select 'homedirs' as dataset, 'd' || doc_id as member, strlen(coalesce(text, '')) as bytes from documents where source in ('src0', 'src1', 'src2', 'src3')
 union all select 'database1', 'o' || o_orderkey, 40 + o_orderkey % 25 from orders where o_custkey % 5 = 0
 union all select 'email', 'c' || conv_id, sum(strlen(coalesce(text, ''))) from conversations group by conv_id
 union all select 'fileservers', 'p' || page_id, strlen(coalesce(html, '')) from pages
 union all select 'mixed1', 'd' || doc_id, strlen(coalesce(text, '')) from documents where source in ('src4', 'src5', 'src6', 'src7')
 union all select 'mixed1', 'c' || conv_id, sum(strlen(coalesce(text, ''))) from conversations group by conv_id
 union all select 'mixed2', 'd' || doc_id, strlen(coalesce(text, '')) from documents where source in ('src8', 'src9', 'src10', 'src11', 'src12', 'src13')
 union all select 'workstations', 'd' || doc_id, strlen(coalesce(text, '')) from documents where source in ('src14', 'src15', 'src16', 'src17', 'src18', 'src19')
 union all select 'database2', 's' || s_suppkey, 60 + s_suppkey % 30 from supplier"""

#: The retained references of every dataset, as SQL: what ``backups.retained`` does.
RETAINED_SQL = "with members as (" + MEMBERS_SQL + "), sets as (select * from (values " + ", ".join(f"('{x.name}', {x.full_days}, {x.between}, {x.full_kept}, {x.between_kept}, {x.edit_pct})" for x in backups.DATASETS) + f""") t(dataset, full_days, between_kind, full_kept, between_kept, edit_pct)
), days as (select members.*, full_days, between_kind, full_kept, between_kept, day, day > 0 and ('0x' || md5(member || '-' || day)[1:8])::bigint % 1000 < edit_pct as edited from members join sets using (dataset), (select unnest(range(0, {backups.HORIZON})) as day)
), versions as (select *, coalesce(max(case when edited then day end) over (partition by dataset, member order by day rows unbounded preceding), 0) as version from days
), kept as (select *, day % full_days = 0 as is_full from versions where (day % full_days = 0 and day >= {backups.HORIZON} - full_kept) or (day % full_days <> 0 and between_kind > 0 and day >= {backups.HORIZON} - between_kept and (between_kind = 2 or edited))
), refs as (select dataset, day, member, md5(dataset || '/' || member || '/' || version) as fp, bytes + version as size, date '2024-01-01' + day::int as mtime from kept)
"""


def dataset_members(spark, d) -> DataFrame:
    """The eight stand-ins' members: (dataset, member, bytes)."""
    bytes_of = lambda c: F.octet_length(F.coalesce(c, F.lit(""))).cast("long")
    docs = T.table(spark, d, "documents").select("source", F.concat(F.lit("d"), "doc_id").alias("member"), bytes_of(F.col("text")).alias("bytes"))
    talks = T.table(spark, d, "conversations").groupBy(F.concat(F.lit("c"), "conv_id").alias("member")).agg(F.sum(bytes_of(F.col("text"))).alias("bytes"))
    name = lambda rows, n: rows.select(F.lit(n).alias("dataset"), "member", F.col("bytes").cast("long").alias("bytes"))
    from_sources = lambda n, low, high: name(docs.where(F.col("source").isin([f"src{i}" for i in range(low, high + 1)])), n)
    orders = T.table(spark, d, "orders").where("o_custkey % 5 = 0").select(F.concat(F.lit("o"), "o_orderkey").alias("member"), (40 + F.col("o_orderkey") % 25).alias("bytes"))
    pages = T.table(spark, d, "pages").select(F.concat(F.lit("p"), "page_id").alias("member"), bytes_of(F.col("html")).alias("bytes"))
    suppliers = T.table(spark, d, "supplier").select(F.concat(F.lit("s"), "s_suppkey").alias("member"), (60 + F.col("s_suppkey") % 30).alias("bytes"))
    parts = [
        from_sources("homedirs", 0, 3), name(orders, "database1"), name(talks, "email"), name(pages, "fileservers"), from_sources("mixed1", 4, 7), name(talks, "mixed1"),
        from_sources("mixed2", 8, 13), from_sources("workstations", 14, 19), name(suppliers, "database2"),
    ]
    return reduce(DataFrame.unionByName, parts)


_END = f"date '2024-01-01' + {backups.HORIZON}"
_SUMMARY_SQL = RETAINED_SQL + f""", chunks as (select dataset, fp, count(*) as n, sum(size) as b, min(size) as one, min(mtime) as born from refs group by all
), weeks as (select dataset, round(avg(b / one), 6) as week_dedup from (select dataset, week, sum(b)::double as b, sum(one)::double as one from (select dataset, date_trunc('week', mtime) as week, fp, sum(size) as b, min(size) as one from refs group by all) group by all) group by 1
), ages as (select dataset, min(age) as age from (select dataset, age, sum(w) over (partition by dataset order by age) as run, sum(w) over (partition by dataset) as total from (select dataset, date_diff('day', born, {_END}) as age, sum(one) as w from chunks group by all)) where run * 2 >= total group by 1)
"""


@query("w12_datasets", _SUMMARY_SQL + "select c.dataset, size_bytes, dedup, week_dedup, round(age / 7, 6) as median_age_weeks, class, kind as type, schedule, retention from (select dataset, sum(b)::bigint as size_bytes, round(sum(b) / sum(one), 6) as dedup from chunks group by 1) c join weeks using (dataset) join ages using (dataset) join (values " + ", ".join(f"('{x.name}', '{x.kind}', '{x.content}', '{x.schedule}', '{x.retention}')" for x in backups.DATASETS) + ") t(dataset, class, kind, schedule, retention) using (dataset)")
def w12(spark, d):
    """Size, dedup, one-week dedup and median age of the eight stand-ins, with their descriptors."""
    rows = written(backups.retained(dataset_members(spark, d)), "retained")
    return dedup.dataset_summary(rows, F.date_add(F.lit("2024-01-01").cast("date"), backups.HORIZON), descriptors=backups.descriptors(spark))


@query("w12_weekly_churn", RETAINED_SQL + ", w as (select dataset, min(day) // 7 as week, min(size) as one from refs group by dataset, fp), l as (select dataset, day // 7 as week, sum(size) as logical from refs group by all), p as (select dataset, week, sum(one) as physical from w group by all) select dataset, l.week, logical::bigint as logical_bytes, coalesce(physical, 0)::bigint as new_physical_bytes from l left join p using (dataset, week)")
def w12_churn(spark, d):
    """Logical bytes written a week, and those new to the store: churn before and after dedup."""
    rows = written(backups.retained(dataset_members(spark, d)), "retained")
    week = F.floor(F.col("day") / 7).alias("week")
    new = rows.groupBy("dataset", "fp").agg(F.min("day").alias("day"), F.first("size").alias("one")).groupBy("dataset", week).agg(F.sum("one").alias("new_physical_bytes"))
    return rows.groupBy("dataset", week).agg(F.sum("size").alias("logical_bytes")).join(new, ["dataset", "week"], "left").fillna(0, ["new_physical_bytes"])


@query("w05_half_retention", "select i::bigint as weeks, (i * 7)::bigint as retention_days, ((i * 7 + 1) // 2)::bigint as median_age_days from range(2, 13) t(i)")
def w05_half(spark, d):
    """Series of known retention, equal writes a day: the median age is half the retention."""
    from stowage.operators.distributions import weighted_quantile

    days = spark.range(2, 13).select(F.col("id").alias("weeks"), (F.col("id") * 7).alias("retention_days")).withColumn("age", F.explode(F.sequence(F.lit(1).cast("long"), F.col("retention_days"))))
    return weighted_quantile(days.withColumn("size", F.lit(100)), "age", "size", by=("weeks", "retention_days")).select("weeks", "retention_days", F.col("value").cast("long").alias("median_age_days"))


_EDITED = "('0x' || md5(member || '-' || g)[1:8])::bigint % 100 < 10"


@query("w06_series_churn", "with members as (select source as dataset, doc_id as member, strlen(coalesce(text, '')) as bytes from documents union all select 'email', conv_id, strlen(string_agg(text, chr(10) order by turn, text)) from conversations group by conv_id), " + f"gens as (select *, case when g > 0 and {_EDITED} then length('<' || member || '.' || g || '>') else 0 end as more from members, (select unnest(range(0, 5)) as g)), grown as (select dataset, g, bytes + sum(more) over (partition by dataset, member order by g) as size from gens), w as (select dataset, g as gen, sum(size)::bigint as written from grown group by all), f as (select w.*, coalesce(p.written, 0)::bigint as freed from w left join w p on p.dataset = w.dataset and p.gen = w.gen - 3), s as (select *, sum(written) over (partition by dataset order by gen rows between unbounded preceding and 1 preceding) - coalesce(sum(freed) over (partition by dataset order by gen rows between unbounded preceding and 1 preceding), 0) as stock from f) select dataset, gen, written, freed, round(freed / nullif(stock::double, 0.0), 6) as churn from s")
def w06s(spark, d):
    """Freed share per generation of a series kept three generations, logical bytes."""
    e = backups.expire(series(spark, d, ordered=False), 3)
    w = Window.partitionBy("dataset").orderBy("gen").rowsBetween(Window.unboundedPreceding, -1)
    stock = F.sum("written").over(w) - F.coalesce(F.sum("freed").over(w), F.lit(0))
    return e.withColumn("stock", stock).select("dataset", "gen", "written", "freed", fleet.share(F.col("freed"), F.col("stock")).alias("churn"))


def contents(spark, d) -> DataFrame:
    """Unique chunks with content of documents, pages, conversations and embeddings."""
    docs = T.table(spark, d, "documents").select(F.lit("documents").alias("dataset"), F.col("doc_id").alias("at"), F.col("text").cast("binary").alias("content"))
    pages = T.table(spark, d, "pages").select(F.lit("pages").alias("dataset"), F.col("page_id").alias("at"), F.col("html").cast("binary").alias("content"))
    talk = T.table(spark, d, "conversations").select(F.lit("conversations").alias("dataset"), (F.col("conv_id") * 1000 + F.col("turn")).alias("at"), F.col("text").cast("binary").alias("content"))
    packed = surface.float_bytes("embedding")
    vectors = T.table(spark, d, "embeddings").select(F.lit("embeddings").alias("dataset"), F.col("vec_id").alias("at"), packed.alias("content"))
    rows = docs.unionByName(pages).unionByName(talk).unionByName(vectors).where("content is not null")
    return rows.groupBy("dataset", F.sha1("content").alias("fp")).agg(F.min("at").alias("at"), F.first("content").alias("content")).withColumn("size", F.octet_length("content").cast("long"))


@query("m25_local_compression")
def m25(spark, d):
    return compress.local(contents(spark, d))


@query("b08_isolated")
def b08(spark, d):
    return compress.isolated(contents(spark, d))


@query("w11_compression")
def w11(spark, d):
    c = written(contents(spark, d), "contents")
    return compress.local(c).withColumn("way", F.lit("regions")).unionByName(compress.isolated(c).withColumn("way", F.lit("alone")))


@query("w21_planted", "with p as (select item_id, text from benchmark where length(text) > 0) select coalesce(quality, -1)::int as quality, count(*) as documents, count(*) filter (hit) as planted from (select d.doc_id, quality, exists (select 1 from p where contains(d.text, p.text)) as hit from documents d left join (select doc_id, max(quality) as quality from labels group by 1) using (doc_id)) group by 1")
def w21(spark, d):
    """Documents that hold a benchmark passage whole, by quality label."""
    passages = T.table(spark, d, "benchmark").where(F.length("text") > 0).select("item_id", F.col("text").alias("p"))
    docs = T.table(spark, d, "documents").select("doc_id", F.col("text").alias("t"))
    # A document that holds a passage holds all its words but the outer two whole: the longest is the join's key.
    inner = F.slice(F.split("p", " "), 2, F.greatest(F.size(F.split("p", " ")) - 2, F.lit(0)))
    anchored = passages.withColumn("word", F.array_max(F.transform(inner, lambda x: F.struct(F.length(x).alias("n"), x.alias("w"))))["w"])
    holding = docs.select("*", F.explode(F.array_distinct(F.split("t", " "))).alias("word"))
    found = choose_join(holding, anchored.where("word <> ''"), "word").where(F.contains("t", "p")).select("doc_id")
    # Passages of one or two words have no inner word; each is looked for in every text.
    short = anchored.where("word is null or word = ''").select("p")
    if not short.isEmpty():
        found = found.unionByName(docs.join(F.broadcast(short) if plan_bytes(short) <= BROADCAST_BYTES else short, F.contains("t", "p")).select("doc_id"))
    hit = docs.select("doc_id").join(found.distinct().withColumn("hit", F.lit(True)), "doc_id", "left").withColumn("hit", F.coalesce("hit", F.lit(False)))
    labels = T.table(spark, d, "labels").groupBy("doc_id").agg(F.max("quality").alias("quality"))
    return hit.join(labels, "doc_id", "left").groupBy(F.coalesce("quality", F.lit(-1)).cast("int").alias("quality")).agg(F.count("*").alias("documents"), F.count_if("hit").alias("planted"))
