"""Embedding near-duplicates by PCA-ordered tiled comparison.

Vectors are turned into a PCA basis, so that leading dimensions carry most of a
cosine. Tiles are leaves of a kd-tree over the leading axes; a pair of tiles is
skipped when their boxes are too far apart, otherwise products are accumulated
over a few leading dimensions first, the rest is bounded by suffix norms, and
only pairs that can still reach the threshold go on. Whatever is left is decided
in double precision on the original components.

Equal vectors become one node first, numbered apart from their ids. A tile pair
returns link counts and a spanning forest of its links, never the links
themselves. Vectors that are null, zero, or hold null or non-finite components
link with nothing; vectors of different lengths don't link. Of rows with one
vec_id each counts by itself, with its own vector. Rows without vec_id link like
others but name no component; a component of such rows alone has a null id, and
they are kept. An empty table gives none; other columns are left out.
"""

from __future__ import annotations

import hashlib
import io
import math
import uuid
from collections.abc import Iterator

import numpy as np
import pandas as pd
from pyarrow import fs
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from stowage.llm.components import connected
from stowage.plans.durable import folder, uri, written

#: Bounds: vectors that fit the basis and the tree, and rows of a tile.
MAX_SAMPLE, TILE = 20_000, 2048
AXES, LEAD, SLACK = 8, 16, 1e-4
#: Boxes meet in cells of this width along the first axes; tile pairs of a task.
CELL_AXES, CELL, PAIRS_PER_TASK = 3, 0.25, 16


def _key(v) -> bytes | None:
    """A digest of a usable vector, else None."""
    if v is None:
        return None
    try:
        x = np.asarray(v, np.float64)
    except (TypeError, ValueError):
        return None
    if x.ndim != 1 or not len(x) or not np.isfinite(x).all() or not np.any(x):
        return None
    return hashlib.blake2b((x + 0.0).tobytes(), digest_size=16).digest()


def _keys(parts: Iterator[pd.Series]) -> Iterator[pd.Series]:
    for s in parts:
        yield s.map(_key)


def _basis(sample: list[list[float]]) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Per length: the PCA basis of unit vectors, and the sample's leading axes in it."""
    out = {}
    for dim in {len(v) for v in sample}:
        x = np.array([v for v in sample if len(v) == dim], np.float64)
        x /= np.linalg.norm(x, axis=1, keepdims=True)
        _, vectors = np.linalg.eigh(x.T @ x)
        out[dim] = (np.ascontiguousarray(vectors[:, ::-1]), x @ vectors[:, ::-1][:, :AXES])
    return out


def _tree(points: np.ndarray, leaf: int) -> list | None:
    """A kd-tree as nested [axis, cut, low, high]."""
    if len(points) <= leaf:
        return None
    axis = int(np.argmax(points.max(axis=0) - points.min(axis=0)))
    cut = float(np.median(points[:, axis]))
    low, high = points[points[:, axis] < cut], points[points[:, axis] >= cut]
    if not len(low) or not len(high):
        return None
    return [axis, cut, _tree(low, leaf), _tree(high, leaf)]


def _forest(links: np.ndarray) -> list[tuple[int, int]]:
    """Row and column numbers (columns after the rows) joined as stars, one per component of a bipartite matrix."""
    n, out = len(links), []
    free_rows, free_cols = links.any(axis=1), np.ones(links.shape[1], bool)
    for r in np.flatnonzero(free_rows):
        if not free_rows[r]:
            continue
        rows = np.array([r])
        free_rows[r] = False
        while len(rows):
            cols = np.flatnonzero(links[rows].any(axis=0) & free_cols)
            free_cols[cols] = False
            out += [(int(r), n + int(c)) for c in cols]
            rows = np.flatnonzero(links[:, cols].any(axis=1) & free_rows) if len(cols) else cols
            free_rows[rows] = False
            out += [(int(r), int(x)) for x in rows]
    return out


def compare(a: dict, b: dict, threshold: float, same: bool) -> np.ndarray:
    """The boolean matrix of links between two tiles."""
    ra, rb = a["turned"], b["turned"]
    rows, cols, dim, at = np.arange(len(ra)), np.arange(len(rb)), ra.shape[1], 0
    links = np.zeros((len(ra), len(rb)), bool)
    partial, lead = np.zeros((len(ra), len(rb)), np.float32), min(LEAD, dim)
    open_pairs = np.ones((len(ra), len(rb)), bool)
    while True:
        partial += ra[rows, at:lead] @ rb[cols, at:lead].T
        rest_a, rest_b = (np.sqrt(np.maximum(0, (r[:, lead:] ** 2).sum(axis=1))) for r in (ra[rows], rb[cols]))
        open_pairs &= partial + rest_a[:, None] * rest_b[None, :] >= threshold - SLACK
        at, lead = lead, min(dim, 2 * lead)
        keep_r, keep_c = open_pairs.any(axis=1), open_pairs.any(axis=0)
        if not keep_r.any():
            return links
        if at == dim or open_pairs.sum() * 8 < open_pairs.size:
            break
        if keep_r.mean() < 0.7 or keep_c.mean() < 0.7:
            rows, cols = rows[keep_r], cols[keep_c]
            partial, open_pairs = partial[np.ix_(keep_r, keep_c)], open_pairs[np.ix_(keep_r, keep_c)]
    i, j = np.nonzero(open_pairs)
    i, j = rows[i], cols[j]
    if same:
        i, j = i[i < j], j[i < j]
    for s in range(0, len(i), 1 << 16):
        p, q = i[s : s + (1 << 16)], j[s : s + (1 << 16)]
        cosine = np.einsum("ij,ij->i", a["x"][p], b["x"][q]) / (a["norm"][p] * b["norm"][q])
        links[p, q] = cosine >= threshold
    return links


def link(vectors: DataFrame, threshold: float = 0.9, tile: int = TILE, max_sample: int = MAX_SAMPLE) -> DataFrame:
    """vec_id, n_links, component_id and kept of every row of ``vectors`` (vec_id, embedding and any others)."""
    spark = vectors.sparkSession
    keyed = written(vectors.select("vec_id", "embedding", F.pandas_udf(_keys, "binary")("embedding").alias("key")), "vectors")
    usable = keyed.where("key is not null")
    alike = usable.groupBy("key").agg(F.min("vec_id").alias("first_id"), F.count("*").alias("copies"))
    # The number is written with its vector, so that it stays whatever runs again.
    one_each = usable.groupBy("key", "embedding").agg(F.count("*").alias("same")).dropDuplicates(["key"])
    reps = written(one_each.join(alike, "key").select("key", "embedding", "first_id", "copies", F.monotonically_increasing_id().alias("rep")), "nodes")
    n = reps.count()
    if not n:
        return keyed.select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"), F.lit(True).alias("kept"))
    chosen = reps if n <= max_sample else reps.where(F.pmod(F.xxhash64("key"), F.lit(n)) < max_sample)
    sample = [r[0] for r in chosen.select("embedding").toLocalIterator()]
    fitted = {d: (basis, _tree(points, max(1, int(len(points) * tile / (2 * n))))) for d, (basis, points) in _basis(sample).items()}

    def place(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for pdf in parts:
            leaf = []
            for v in pdf["embedding"]:
                x = np.asarray(v, np.float64)
                x = x / np.linalg.norm(x)
                basis, tree = fitted.get(len(x), (np.eye(len(x)), None))
                point, name = x @ basis[:, :AXES], 1
                while tree is not None:
                    name, tree = (2 * name, tree[2]) if point[tree[0]] < tree[1] else (2 * name + 1, tree[3])
                leaf.append(name)
            yield pd.DataFrame({"dim": [len(v) for v in pdf["embedding"]], "leaf": leaf, "rep": pdf["rep"], "copies": pdf["copies"], "embedding": pdf["embedding"]})

    placed = written(reps.mapInPandas(place, "dim int, leaf long, rep long, copies long, embedding array<double>"), "placed")
    # Large leaves are cut by hash, so that no tile outgrows a task.
    sizes = placed.groupBy("dim", "leaf").agg(F.count("*").alias("n")).withColumn("cuts", F.ceil(F.col("n") / tile))
    tiles = placed.join(sizes.select("dim", "leaf", "cuts"), ["dim", "leaf"]).withColumn("cut", F.pmod(F.xxhash64("rep"), F.col("cuts")))
    base = uri(spark, f"{folder(spark)}/tiles-{uuid.uuid4().hex}")

    def save(pdf: pd.DataFrame) -> pd.DataFrame:
        dim, leaf, cut = int(pdf["dim"][0]), int(pdf["leaf"][0]), int(pdf["cut"][0])
        x = np.array(pdf["embedding"].tolist(), np.float64).reshape(len(pdf), dim)
        norm = np.linalg.norm(x, axis=1)
        turned = x / norm[:, None] @ fitted[dim][0] if dim in fitted else x / norm[:, None]
        name = f"{dim}-{leaf}-{cut}-{uuid.uuid4().hex}.npz"
        body = io.BytesIO()
        np.savez(body, x=x, norm=norm, turned=turned.astype(np.float32), rep=pdf["rep"].to_numpy(np.int64), copies=pdf["copies"].to_numpy(np.int64))
        store, root = fs.FileSystem.from_uri(base)
        store.create_dir(root, recursive=True)
        with store.open_output_stream(f"{root}/{name}", compression=None) as f:
            f.write(body.getvalue())
        axes = turned[:, :AXES]
        return pd.DataFrame({"dim": [dim], "name": [name], "low": [axes.min(axis=0).tolist()], "high": [axes.max(axis=0).tolist()]})

    tasks = max(spark.sparkContext.defaultParallelism, -(-n // tile))
    tiles = tiles.repartition(tasks, "dim", "leaf", "cut")
    boxes = written(tiles.groupBy("dim", "leaf", "cut").applyInPandas(save, "dim int, name string, low array<double>, high array<double>"), "boxes")
    reach = 2 - 2 * threshold + SLACK
    gap = F.aggregate(
        F.zip_with(F.arrays_zip("x.low", "x.high"), F.arrays_zip("y.low", "y.high"), lambda p, q: F.greatest(F.lit(0.0), p["low"] - q["high"], q["low"] - p["high"])),
        F.lit(0.0), lambda s, g: s + g * g,
    )

    def in_cells(margin: float) -> DataFrame:
        """Boxes in all cells that they touch along the first axes, widened by a margin; shorter vectors have fewer axes."""
        out = boxes
        for k in range(CELL_AXES):
            low, high = F.coalesce(F.get("low", F.lit(k)), F.lit(0.0)) - margin, F.coalesce(F.get("high", F.lit(k)), F.lit(0.0)) + margin
            out = out.withColumn(f"c{k}", F.explode(F.sequence(F.floor(low / CELL).cast("int"), F.floor(high / CELL).cast("int"))))
        return out

    cells = [f"c{k}" for k in range(CELL_AXES)]
    x, y = in_cells(0.0).alias("x"), in_cells(math.sqrt(max(0.0, reach))).alias("y")
    same_cell = F.col("x.dim") == F.col("y.dim")
    for c in cells:
        same_cell &= F.col(f"x.{c}") == F.col(f"y.{c}")
    pairs = x.join(y, same_cell & (F.col("x.name") <= F.col("y.name"))).where(gap <= reach)
    pairs = written(pairs.select(F.col("x.name").alias("first"), F.col("y.name").alias("second")).distinct(), "tile-pairs")
    tasks = max(spark.sparkContext.defaultParallelism, -(-pairs.count() // PAIRS_PER_TASK))

    def run(parts: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        store, root = fs.FileSystem.from_uri(base)
        held: dict[str, dict] = {}

        def load(name: str) -> dict:
            if name not in held:
                if len(held) > 8:
                    held.clear()
                with store.open_input_file(f"{root}/{name}") as f:
                    held[name] = dict(np.load(io.BytesIO(f.read())))
            return held[name]

        for pdf in parts:
            counts: dict[int, int] = {}
            forest: list[tuple[int, int]] = []
            for first, second in zip(pdf["first"], pdf["second"]):
                a, b = load(first), load(second)
                links = compare(a, b, threshold, first == second)
                if not links.any():
                    continue
                ids = np.concatenate((a["rep"], b["rep"]))
                for rep, c in [*zip(a["rep"], links @ b["copies"]), *zip(b["rep"], links.T @ a["copies"])]:
                    if c:
                        counts[int(rep)] = counts.get(int(rep), 0) + int(c)
                forest += [(int(ids[p]), int(ids[q])) for p, q in _forest(links)]
            yield pd.DataFrame([(k, v, None) for k, v in counts.items()] + [(p, None, q) for p, q in forest], columns=["rep", "n", "other"]).astype("Int64")

    found = written(pairs.repartition(tasks, "first", "second").mapInPandas(run, "rep long, n long, other long"), "found")
    parts = connected(found.where("other is not null").select(F.col("rep").alias("a"), F.col("other").alias("b")))
    counts = found.where("n is not null").groupBy("rep").agg(F.sum("n").alias("n"))
    placed = reps.select("key", "rep", "first_id", "copies").join(counts, "rep", "left").join(parts.withColumnRenamed("node", "rep"), "rep", "left")
    placed = placed.withColumn("component", F.coalesce("component", "rep"))
    smallest = placed.groupBy("component").agg(F.min("first_id").alias("component_id"))
    nodes = placed.join(smallest, "component").select("key", (F.col("copies") - 1 + F.coalesce("n", F.lit(0))).alias("n_links"), "component_id", F.lit(True).alias("known"))
    out = keyed.select("vec_id", "key").join(nodes, "key", "left").select(
        "vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.when(F.col("known"), F.col("component_id")).otherwise(F.col("vec_id")).alias("component_id")
    )
    return out.withColumn("kept", F.col("vec_id").eqNullSafe(F.col("component_id")))


#: For DuckDB, over a view ``embeddings``: all pairs, and components by repeated minima.
ORACLE = """
with recursive v as (
  select vec_id, list_transform(embedding, lambda x: x::double) as e from embeddings
  where embedding is not null and len(list_filter(embedding, lambda x: x is null or isnan(x) or isinf(x))) = 0
), u as (
  select vec_id, e, sqrt(list_sum(list_transform(e, lambda x: x * x))) as s from v
), l as (
  select a.vec_id as a, b.vec_id as b from u a join u b on a.vec_id <> b.vec_id and a.s > 0 and b.s > 0 and len(a.e) = len(b.e)
  where list_dot_product(a.e, b.e) / (a.s * b.s) >= 0.9
), reach(a, b) as (
  select a, b from l union select r.a, l.b from reach r join l on r.b = l.a
)
select vec_id, (select count(*) from l where l.a = vec_id)::bigint as n_links,
       least(vec_id, coalesce((select min(b) from reach where reach.a = vec_id), vec_id)) as component_id,
       vec_id = least(vec_id, coalesce((select min(b) from reach where reach.a = vec_id), vec_id)) as kept
from embeddings
"""
