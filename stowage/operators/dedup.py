"""Dedup ratios of recipes, whole files, windows and units."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from stowage.operators import overhead
from stowage.operators.distributions import weighted_quantile


def _by_chunk(recipe: DataFrame, by: tuple[str, ...]) -> DataFrame:
    """One row per chunk and group: partial sums per task make hot chunks harmless."""
    return recipe.groupBy(*by, "fp").agg(F.count("*").alias("refs"), F.sum("size").alias("bytes"), F.first("size").alias("one"))


def ratio(recipe: DataFrame, by: tuple[str, ...] = ()) -> DataFrame:
    """Logical over unique bytes; null where nothing is stored."""
    out = _by_chunk(recipe, by).groupBy(*by).agg(
        F.sum("refs").alias("refs"), F.count("*").alias("uniques"), F.sum("bytes").alias("logical_bytes"), F.sum("one").cast("long").alias("unique_bytes")
    )
    return _with_ratio(out)


def _with_ratio(counts: DataFrame) -> DataFrame:
    return counts.withColumn("ratio", F.round(F.col("logical_bytes") / F.nullif(F.col("unique_bytes"), F.lit(0)), 6))


def ratio_approx(recipe: DataFrame, method: str = "hll", k: int = 8) -> DataFrame:
    """An estimate without the wide shuffle: distinct counts by HLL, or exact over one fingerprint in ``k``."""
    if method == "sample":
        return ratio(recipe.where(F.pmod(F.conv(F.substring(F.md5("fp"), 1, 8), 16, 10).cast("long"), F.lit(k)) == 0))
    counts = recipe.agg(F.count("*").alias("refs"), F.hll_sketch_estimate(F.hll_sketch_agg("fp", 14)).alias("uniques"))
    return counts.withColumn("ratio", F.round(F.col("refs") / F.col("uniques"), 6))


def windowed(recipe: DataFrame, weighting: str = "mean_of_weeks") -> DataFrame:
    """Dedup inside each week of first write, averaged over weeks or pooled."""
    weeks = ratio(recipe.withColumn("week", F.date_trunc("week", "mtime")), ("week",))
    if weighting == "pooled":
        return weeks.agg(F.count("*").alias("weeks"), F.round(F.sum("logical_bytes") / F.sum("unique_bytes"), 6).alias("ratio"))
    return weeks.agg(F.count("*").alias("weeks"), F.round(F.avg(F.col("logical_bytes") / F.col("unique_bytes")), 6).alias("ratio"))


def median_age(recipe: DataFrame, as_of: Column, basis: str = "physical", by: tuple[str, ...] = ()) -> DataFrame:
    """Median age in days: of stored bytes since first write, or of logical bytes since theirs."""
    if basis == "physical":
        rows = recipe.groupBy(*by, "fp").agg(F.min("mtime").alias("mtime"), F.first("size").alias("size"))
    else:
        rows = recipe
    return weighted_quantile(rows.withColumn("age", F.datediff(as_of, "mtime")), "age", "size", by=by).withColumnRenamed("value", "median_age_days")


def dataset_summary(recipe: DataFrame, as_of: Column, by: str = "dataset", descriptors: DataFrame | None = None) -> DataFrame:
    """Size, dedup, one-week dedup and median age of each dataset, with its descriptors (a small table) if given."""
    weeks = ratio(recipe.withColumn("week", F.date_trunc("week", "mtime")), (by, "week")).groupBy(by).agg(F.round(F.avg(F.col("logical_bytes") / F.col("unique_bytes")), 6).alias("week_dedup"))
    age = median_age(recipe, as_of, by=(by,)).select(by, F.round(F.col("median_age_days") / 7, 6).alias("median_age_weeks"))
    out = ratio(recipe, (by,)).select(by, F.col("logical_bytes").alias("size_bytes"), F.col("ratio").alias("dedup")).join(weeks, by).join(age, by)
    return out if descriptors is None else out.join(F.broadcast(descriptors), by, "left")


def whole_file(files: DataFrame, content: str, by: tuple[str, ...] = ()) -> DataFrame:
    """Dedup of files as wholes, by a hash of their bytes."""
    data = F.coalesce(F.col(content), F.lit("")).cast("binary")
    return ratio(files.select(*by, F.sha1(data).alias("fp"), F.octet_length(data).cast("long").alias("size")), by)


def whole_file_of_recipe(recipe: DataFrame) -> DataFrame:
    """Dedup of files as wholes, from recipes alone: a commutative digest of (position, fingerprint)."""
    member = F.xxhash64("pos", "fp")
    files = recipe.groupBy("file_id").agg(F.bit_xor(member).alias("x"), F.count("*").alias("n"), F.sum("size").alias("size"))
    return ratio(files.select(F.concat_ws("-", "x", "n", "size").alias("fp"), "size"))


def net_measured(recipe: DataFrame, metadata: int = overhead.METADATA, by: tuple[str, ...] = ()) -> DataFrame:
    """Net dedup from real counts of chunks and references."""
    return _with_net(ratio(recipe, by), metadata)


def net_of_sizes(units: DataFrame, targets: list[int], copies: bool = False) -> DataFrame:
    """``net_measured`` by (dataset, target_bytes) of n units of many targets each, marked by the bits of ``of``.

    The units of every target cover the same bytes, so logical bytes are summed once. Rows are
    shuffled as they are: counts for every target would make them twice as large. With ``copies``
    most units come several times in a task, and are summed up before the shuffle.
    """
    bit = lambda i: F.col("n") * F.shiftright("of", i).bitwiseAND(1)
    n = range(len(targets))
    dealt = units if copies else units.repartition("dataset", "fp")
    by_chunk = dealt.groupBy("dataset", "fp").agg(F.min("size").alias("one"), F.sum(F.col("size") * bit(0)).alias("bytes"), *[F.sum(bit(i)).alias(f"r{i}") for i in n])
    of = lambda i: [F.sum(f"r{i}").alias(f"refs{i}"), F.count_if(F.col(f"r{i}") > 0).alias(f"uniques{i}"), F.sum(F.when(F.col(f"r{i}") > 0, F.col("one"))).alias(f"unique_bytes{i}")]
    totals = by_chunk.groupBy("dataset").agg(F.sum("bytes").alias("logical_bytes"), *[c for i in n for c in of(i)])
    each = [F.struct(F.lit(t).alias("target_bytes"), *[F.col(f"{c}{i}").alias(c) for c in ("refs", "uniques", "unique_bytes")]) for i, t in enumerate(targets)]
    return _with_net(_with_ratio(totals.select("dataset", "logical_bytes", F.explode(F.array(*each)).alias("u")).select("dataset", "u.*", "logical_bytes")))


def _with_net(r: DataFrame, metadata: int = overhead.METADATA) -> DataFrame:
    paid = F.col("unique_bytes") + metadata * (F.col("uniques") + F.col("refs"))
    return r.withColumn("overhead_bytes", metadata * (F.col("uniques") + F.col("refs"))).withColumn("net", F.round(F.col("logical_bytes") / paid, 6))


def by_system(recipe: DataFrame, system: str = "system_id") -> DataFrame:
    """Dedup of every system by itself."""
    return ratio(recipe, (system,))


def distribution(recipe: DataFrame, system: str = "system_id") -> DataFrame:
    """Mean of the systems' ratios, and the ratio of their totals."""
    return by_system(recipe, system).agg(
        F.count("*").alias("systems"), F.round(F.avg(F.col("logical_bytes") / F.col("unique_bytes")), 6).alias("mean_of_ratios"),
        F.round(F.sum("logical_bytes") / F.sum("unique_bytes"), 6).alias("ratio_of_totals"),
    )


def halving_gain(by_unit: DataFrame) -> DataFrame:
    """Of (dataset, target_bytes, raw, net): gain of each unit over the next larger one."""
    up = Window.partitionBy("dataset").orderBy("target_bytes")
    gain = lambda c: F.round(F.col(c) / F.lead(c).over(up) - 1, 6).alias(f"gain_{c}")
    return by_unit.select("*", gain("raw"), gain("net"))


def collection_saving(recipe: DataFrame) -> DataFrame:
    """Rows of metadata collected per reference against per unique chunk."""
    return ratio(recipe).select("refs", "uniques", F.round(F.col("refs") / F.col("uniques"), 6).alias("saving"))


def index_bytes(recipe: DataFrame, metadata: int = overhead.METADATA) -> DataFrame:
    return ratio(recipe).select("uniques", (F.col("uniques") * metadata).alias("index_bytes"))
