"""Embedding near-duplicates by PCA-ordered tiled comparison.

Vectors of one label are compared tile by tile. Coordinates are turned so that the leading ones hold most of
the length; products are accumulated from the front, and the product of suffix norms bounds what the rest can
add. A pair is dropped as soon as the bound is below the threshold. The first coordinate also decides which
tiles meet at all: unit vectors with cosine c differ by at most sqrt(2 - 2c) in any coordinate.
"""

from __future__ import annotations

import math
from collections.abc import Iterator

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import components, stored, table

#: Numbers (classes x dimension) in one tile.
TILE_VALUES = 1 << 18
#: Pairs whose turned product is this near the threshold are decided on the original coordinates.
NEAR = 1e-9


def _rows(column: pa.Array, dim: int) -> np.ndarray:
    return np.asarray(column.flatten().to_numpy(zero_copy_only=False), np.float64).reshape(-1, dim)


def principal_axes(vectors: DataFrame) -> dict[int, np.ndarray]:
    """For each dimension, the axes (columns) of the unit vectors' second moment, largest first.

    Every partition sends one dim x dim sum; the driver gets one such matrix for each dimension.
    """

    def moments(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[int, np.ndarray] = {}
        for batch in batches:
            dims = batch.column("dim").to_numpy()
            for d in np.unique(dims):
                x = _rows(batch.column("v").filter(pa.array(dims == d)), int(d))
                x = x / np.linalg.norm(x, axis=1, keepdims=True)
                sums[int(d)] = sums.get(int(d), 0) + x.T @ x
        for d, m in sums.items():
            yield pa.RecordBatch.from_pydict({"dim": pa.array([d] * d * d, pa.int32()), "at": pa.array(np.arange(d * d), pa.int32()), "s": pa.array(m.ravel())})

    total = vectors.mapInArrow(moments, "dim int, at int, s double").groupBy("dim", "at").agg(F.sum("s").alias("s")).toPandas()
    out = {}
    for d, g in total.groupby("dim"):
        m = np.zeros(d * d)
        m[g["at"].to_numpy()] = g["s"].to_numpy()
        m = m.reshape(d, d)
        out[int(d)] = np.linalg.eigh((m + m.T) / 2)[1][:, ::-1]
    return out


def linked(x: np.ndarray, y: np.ndarray, axes: np.ndarray, threshold: float) -> tuple[np.ndarray, np.ndarray]:
    """Index pairs (i, j) with cosine >= threshold, by leading dimensions first."""
    nx, ny = np.linalg.norm(x, axis=1), np.linalg.norm(y, axis=1)
    u, v = (x / nx[:, None]) @ axes, (y / ny[:, None]) @ axes
    dim = u.shape[1]
    cuts = sorted({min(dim, c) for c in (4, 8, 16, 32, dim)})
    rest_u, rest_v = ({c: np.linalg.norm(w[:, c:], axis=1) for c in cuts} for w in (u, v))
    first = cuts[0]
    found = [], []
    for at in range(0, len(u), 256):
        dot = u[at : at + 256, :first] @ v[:, :first].T
        i, j = np.nonzero(dot + np.outer(rest_u[first][at : at + 256], rest_v[first]) >= threshold - NEAR)
        s = dot[i, j]
        i += at
        for a, b in zip(cuts[:-1], cuts[1:]):
            step = 1 << 16  # pairs looked at together; bounds memory
            s = s + np.concatenate([np.zeros(0), *(np.einsum("kd,kd->k", u[i[k : k + step], a:b], v[j[k : k + step], a:b]) for k in range(0, len(i), step))])
            keep = s + rest_u[b][i] * rest_v[b][j] >= threshold - NEAR
            i, j, s = i[keep], j[keep], s[keep]
        close = np.flatnonzero(np.abs(s - threshold) <= NEAR)
        exact = np.einsum("kd,kd->k", x[i[close]], y[j[close]]) / (nx[i[close]] * ny[j[close]])
        keep = s >= threshold
        keep[close] = exact >= threshold
        found[0].append(i[keep])
        found[1].append(j[keep])
    return tuple(np.concatenate(f) if f else np.zeros(0, int) for f in found)


def _roots(n: int, i: np.ndarray, j: np.ndarray) -> np.ndarray:
    """Smallest index reachable from each of n nodes over the links."""
    root = np.arange(n)
    while len(i):
        low = np.minimum(root[i], root[j])
        new = root.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    return root


def near_duplicates(vectors: DataFrame, threshold: float = 0.98, tile_values: int = TILE_VALUES) -> DataFrame:
    """vec_id, n_links, component_id, kept: one row for each row of vectors (columns vec_id, embedding, label).

    Only rows with equal, non-null labels and equally many components are compared. A vector that is null, zero,
    or has null or non-finite components links with nothing, nor does a row without vec_id or label. Equal
    vectors of a label are one class with a count, so copies cost nothing. Tiles hold about
    ``tile_values`` numbers, whatever the dimension; a tile pair returns counts and local components only, never pairs.
    """
    spark = vectors.sparkSession
    number = lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))
    usable = F.coalesce(
        F.col("vec_id").isNotNull() & F.col("label").isNotNull() & (F.size("embedding") > 0) & F.forall("embedding", number) & F.exists("embedding", lambda v: v != 0), F.lit(False)
    )
    # Vectors move in the type they have; they are widened to doubles where they are compared.
    rows = vectors.select("vec_id", "label", F.col("embedding").alias("v"), usable.alias("ok"))
    classes = stored(rows.filter("ok").groupBy("label", "v").agg(F.min("vec_id").alias("rep"), F.count("*").alias("m")).withColumn("dim", F.size("v")), "classes")
    axes = principal_axes(classes)
    shared = spark.sparkContext.broadcast(axes)
    width = math.sqrt(max(2 - 2 * threshold, 0)) + 1e-6

    def lead(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            dims, strip = batch.column("dim").to_numpy(), np.zeros(batch.num_rows, np.int32)
            for d in np.unique(dims):
                own = dims == d
                x = _rows(batch.column("v").filter(pa.array(own)), int(d))
                strip[own] = np.floor((x @ shared.value[int(d)][:, 0]) / np.linalg.norm(x, axis=1) / width)
            yield batch.append_column("strip", pa.array(strip))

    placed = classes.mapInArrow(lead, T.StructType([*classes.schema.fields, T.StructField("strip", T.IntegerType())]))
    sizes = stored(placed.groupBy("label", "dim", "strip").agg(F.ceil(F.count("*") * F.col("dim") / tile_values).cast("int").alias("subs")), "strips")
    # A class meets every tile of its own and the two neighbouring strips; the pair of tiles is the task.
    own = sizes.withColumnRenamed("subs", "here")
    near = sizes.select(F.col("label").alias("l2"), F.col("dim").alias("d2"), F.col("strip").alias("s2"), F.col("subs").alias("there"))
    meets = own.join(near, (F.col("label") == F.col("l2")) & (F.col("dim") == F.col("d2")) & F.col("s2").between(F.col("strip") - 1, F.col("strip") + 1)).groupBy("label", "dim", "strip").agg(
        F.first("here").alias("here"), F.collect_list(F.struct(F.col("s2"), F.col("there"))).alias("around")
    )
    tiled = placed.join(meets, ["label", "dim", "strip"]).withColumn("sub", F.pmod(F.xxhash64("rep"), F.col("here")).cast("int"))
    mine = F.struct(F.col("strip").alias("s"), F.col("sub").alias("k"))
    others = F.flatten(F.transform("around", lambda a: F.transform(F.sequence(F.lit(0), a["there"] - 1), lambda k: F.struct(a["s2"].alias("s"), k.alias("k")))))
    dealt = tiled.withColumn("other", F.explode(others)).select(
        "label", "dim", "rep", "m", "v", F.least(mine, F.col("other")).alias("lo"), F.greatest(mine, F.col("other")).alias("hi"), (mine == F.least(mine, F.col("other"))).alias("is_lo"), (mine == F.greatest(mine, F.col("other"))).alias("is_hi")
    )

    def compare(g: pd.DataFrame) -> pd.DataFrame:
        g = g.sort_values("rep", ignore_index=True)
        dim = int(g["dim"].iloc[0])
        x, m = np.stack(g["v"].to_numpy()).astype(np.float64), g["m"].to_numpy()
        a, b = np.flatnonzero(g["is_lo"]), np.flatnonzero(g["is_hi"])
        i, j = linked(x[a], x[b], shared.value[dim], threshold)
        i, j = a[i], b[j]
        if g["is_lo"].iloc[0] and g["is_hi"].iloc[0]:  # a tile with itself: each pair came up twice, each class once
            i, j = i[i < j], j[i < j]
        n = np.bincount(i, m[j], len(g)) + np.bincount(j, m[i], len(g))
        root = _roots(len(g), i, j)
        hit = n > 0
        return pd.DataFrame({"rep": g["rep"].to_numpy()[hit], "n": n[hit].astype(np.int64), "root": g["rep"].to_numpy()[root][hit]})

    part = stored(dealt.groupBy("label", "dim", "lo", "hi").applyInPandas(compare, "rep bigint, n bigint, root bigint"), "tiles")
    joined = components(classes.select(F.col("rep").alias("id")).distinct(), part.select(F.col("rep").alias("a"), F.col("root").alias("b")))
    # Equal vec_ids with unequal vectors would be one node; a class is found again by its vector.
    links = part.groupBy("rep").agg(F.sum("n").alias("n"))
    solved = classes.join(links, "rep", "left").join(joined, F.col("rep") == F.col("id")).select(
        F.col("label").alias("_label"), F.col("v").alias("_v"), (F.coalesce("n", F.lit(0)) + F.col("m") - 1).alias("n_links"), F.col("component")
    )
    out = rows.join(solved, F.col("ok") & (F.col("label") == F.col("_label")) & (F.col("v") == F.col("_v")), "left")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("bigint").alias("n_links"), F.coalesce("component", "vec_id").alias("component_id")).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def op9_embedding_near_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    """near_duplicates() of embeddings. Rows without a usable vector, label or id link with nothing and are kept."""
    return near_duplicates(table(spark, sf_dir, "embeddings"))


ORACLE = """
WITH RECURSIVE e AS (
  SELECT vec_id, label, CAST(embedding AS DOUBLE[]) AS v FROM embeddings WHERE label IS NOT NULL AND embedding IS NOT NULL
    AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0 AND len(list_filter(embedding, lambda x: x <> 0)) > 0),
pairs AS (SELECT a.vec_id AS a, b.vec_id AS b FROM e a JOIN e b ON a.label = b.label AND a.vec_id <> b.vec_id AND len(a.v) = len(b.v)
  WHERE list_cosine_similarity(a.v, b.v) >= 0.98),
reach(id, via) AS (SELECT vec_id, vec_id FROM embeddings UNION SELECT r.id, p.b FROM reach r JOIN pairs p ON p.a = r.via),
c AS (SELECT id AS vec_id, min(via) AS component_id FROM reach GROUP BY id),
n AS (SELECT a AS vec_id, count(*) AS n_links FROM pairs GROUP BY a)
SELECT vec_id, coalesce(n_links, 0) AS n_links, component_id, vec_id = component_id AS kept FROM c LEFT JOIN n USING (vec_id)"""
