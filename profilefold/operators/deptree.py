"""Dependence trees: mutual information of item pairs and maximum spanning trees."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilefold.functions.smoothing import LAMBDA, joint, log_ratio, smooth, smooth_joint
from profilefold.operators.profiles import joints
from profilefold.plans.sizes import small


def mi(theta: DataFrame, background: DataFrame | None = None, lam: float = LAMBDA) -> DataFrame:
    """gid, i, j, mi (natural logarithm) of every pair of a profile; smoothed where a background is given."""
    rows = joints(theta).withColumn("c", F.struct("p11", "p10", "p01", "p00"))
    if background is not None:
        bg = small(background)
        one = lambda k: bg.filter("i = j").select(F.col("i").alias(k), F.col("u").alias(f"u_{k}"))
        two = bg.filter("i < j").select("i", "j", F.col("u").alias("u_ij"))
        rows = rows.join(one("i"), "i", "left").join(one("j"), "j", "left").join(two, ["i", "j"], "left").fillna(0.0, ["u_i", "u_j", "u_ij"])
        rows = rows.withColumn("c", smooth_joint(F.col("c"), joint(F.col("u_i"), F.col("u_j"), F.col("u_ij")), lam)).withColumns(
            {"p_i": smooth(F.col("p_i"), F.col("u_i"), lam), "p_j": smooth(F.col("p_j"), F.col("u_j"), lam)}
        )
    a, b, c = F.col("p_i"), F.col("p_j"), F.col("c")
    value = log_ratio(c["p11"], a * b) + log_ratio(c["p10"], a * (1 - b)) + log_ratio(c["p01"], (1 - a) * b) + log_ratio(c["p00"], (1 - a) * (1 - b))
    return rows.select("gid", "i", "j", value.alias("mi"))


def spanning(nodes: list[int], edges: list[tuple[float, int, int]], method: str) -> list[tuple[int, int, float]]:
    """Edges of a maximum spanning tree; ties go to the smaller (i, j)."""
    if method == "kruskal":
        up = {v: v for v in nodes}

        def top(v: int) -> int:
            while up[v] != v:
                up[v] = up[up[v]]
                v = up[v]
            return v

        out = []
        for w, i, j in sorted(edges, key=lambda e: (-e[0], e[1], e[2])):
            a, b = top(i), top(j)
            if a != b:
                up[a] = b
                out.append((i, j, w))
        return out
    if method != "prim":
        raise ValueError("method is kruskal or prim")
    place, n = {v: k for k, v in enumerate(nodes)}, len(nodes)
    weight = np.full((n, n), -np.inf)
    for w, i, j in edges:
        weight[place[i], place[j]] = weight[place[j], place[i]] = w
    best, near, open_ = weight[0].copy() if n else np.zeros(0), np.zeros(n, int), np.ones(n, bool)
    if n:
        open_[0] = False
    out = []
    for _ in range(n - 1):
        k = int(np.flatnonzero(open_)[np.argmax(best[open_])])
        a, b = sorted((nodes[near[k]], nodes[k]))
        out.append((a, b, float(best[k])))
        open_[k] = False
        closer = open_ & (weight[k] > best)
        best[closer], near[closer] = weight[k][closer], k
    return out


def rooted(nodes: list[int], edges: list[tuple[int, int, float]]) -> list[tuple[int, int | None, float, int]]:
    """(child, parent, mi, depth) from the smallest item down, parents first."""
    around: dict[int, list[tuple[int, float]]] = {v: [] for v in nodes}
    for i, j, w in edges:
        around[i].append((j, w))
        around[j].append((i, w))
    out, seen = [], set()
    for start in sorted(nodes):
        if start in seen:
            continue
        seen.add(start)
        queue = [(start, None, 0.0, 0)]
        while queue:
            v, parent, w, depth = queue.pop(0)
            out.append((v, parent, w, depth))
            for x, wx in sorted(around[v]):
                if x not in seen:
                    seen.add(x)
                    queue.append((x, v, wx, depth + 1))
    return out


def fit(heads: DataFrame, information: DataFrame, method: str = "kruskal") -> DataFrame:
    """gid, child, parent (null: root), mi, depth: each profile's maximum spanning tree over its pairs.

    A group is one profile's d^2/2 pairs, so its size does not depend on the data.
    """

    def tree(g: pd.DataFrame) -> pd.DataFrame:
        chi = sorted(g["chi"].iloc[0].tolist())
        known = g.dropna(subset=["i"])
        edges = spanning(chi, [(round(w, 12), int(i), int(j)) for w, i, j in zip(known["mi"], known["i"], known["j"])], method)
        rows = rooted(chi, edges)
        return pd.DataFrame({"gid": g["gid"].iloc[0], "child": [r[0] for r in rows], "parent": pd.array([r[1] for r in rows], "Int32"), "mi": [float(r[2]) for r in rows], "depth": [r[3] for r in rows]})

    joined = heads.select("gid", "chi").join(information, "gid", "left")
    kind = heads.schema["gid"].dataType.simpleString()
    return joined.groupBy("gid").applyInPandas(tree, f"gid {kind}, child int, parent int, mi double, depth int")
