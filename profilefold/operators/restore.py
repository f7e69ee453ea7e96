"""Support estimates of patterns from profiles: independence, chain, dependence tree; choice among profiles."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from profilefold.operators import deptree
from profilefold.operators.profiles import Profiles
from profilefold.plans.sizes import small

METHODS = ("indep", "chain", "tree", "tree_sequential", "tree_local")


def candidates(patterns: DataFrame, heads: DataFrame) -> DataFrame:
    """(pid, items, gid, rho, chi) for every profile whose master pattern holds the pattern.

    Patterns meet profiles on their first item, so only profiles that hold it are tested.
    """
    by_item = heads.select("gid", "rho", "chi", F.explode("chi").alias("_a"))
    return patterns.select("pid", "items", F.get("items", F.lit(0)).alias("_a")).join(small(by_item), "_a").filter(F.size(F.array_except("items", "chi")) == 0).drop("_a")


def _singles(theta: DataFrame) -> DataFrame:
    return small(theta.filter("i = j").select(F.col("gid").alias("_g"), F.col("i").alias("_i"), F.col("p").alias("p_i")))


def indep(pairs: DataFrame, theta: DataFrame) -> DataFrame:
    rows = pairs.select("pid", "gid", "rho", F.explode("items").alias("x")).join(_singles(theta), (F.col("gid") == F.col("_g")) & (F.col("x") == F.col("_i")), "left")
    return rows.groupBy("pid", "gid").agg((F.first("rho") * F.product(F.coalesce("p_i", F.lit(0.0)))).alias("s_hat"))


def chain(pairs: DataFrame, theta: DataFrame, order: str = "id") -> DataFrame:
    """First item's probability times each next one's given its predecessor. A conditional on probability 0 is 0.

    order id: by item id. support: by falling single probability in the profile, then id. given: as in ``items``.
    """
    rows = pairs.select("pid", "gid", "rho", F.posexplode("items").alias("at", "x")).join(_singles(theta), (F.col("gid") == F.col("_g")) & (F.col("x") == F.col("_i")), "left").drop("_g", "_i")
    by = {"id": [F.col("x")], "support": [F.desc("p_i"), F.col("x")], "given": [F.col("at")]}[order]
    w = Window.partitionBy("pid", "gid").orderBy(*by)
    rows = rows.withColumns({"before": F.lag("x").over(w), "p_before": F.lag("p_i").over(w)})
    two = small(theta.filter("i < j").select(F.col("gid").alias("_g"), F.col("i").alias("_i"), F.col("j").alias("_j"), F.col("p").alias("p_ij")))
    rows = rows.join(two, (F.col("gid") == F.col("_g")) & (F.least("before", "x") == F.col("_i")) & (F.greatest("before", "x") == F.col("_j")), "left")
    factor = F.when(F.col("before").isNull(), F.col("p_i")).when(F.col("p_before") > 0, F.coalesce("p_ij", F.lit(0.0)) / F.col("p_before")).otherwise(0.0)
    return rows.groupBy("pid", "gid").agg((F.first("rho") * F.product(F.coalesce(factor, F.lit(0.0)))).alias("s_hat"))


def _all_present(nodes: list[tuple[int, int | None]], single: dict[int, float], pair: dict[tuple[int, int], float], asked: np.ndarray, place: dict[int, int]) -> np.ndarray:
    """P(all asked items present) in the tree, for each row of a 0/1 matrix: beliefs are passed upward once.

    Branches without an asked item sum to one, so only those towards asked items carry anything.
    """
    m = len(asked)
    up = {v: np.ones((m, 2)) for v, _ in nodes}  # message product at a node, by its state 0 or 1
    total = np.ones(m)
    for v, parent in reversed(nodes):
        belief = up[v]
        belief[asked[:, place[v]] == 1, 0] = 0.0
        p = single[v]
        if parent is None:
            total *= (1 - p) * belief[:, 0] + p * belief[:, 1]
            continue
        q, both = single[parent], pair[min(v, parent), max(v, parent)]
        on1 = both / q if q > 0 else 0.0
        on0 = (p - both) / (1 - q) if q < 1 else 0.0
        up[parent][:, 1] *= on1 * belief[:, 1] + (1 - on1) * belief[:, 0]
        up[parent][:, 0] *= on0 * belief[:, 1] + (1 - on0) * belief[:, 0]
    return total


def _theta(g: pd.DataFrame) -> tuple[dict[int, float], dict[tuple[int, int], float]]:
    t = list(zip(g["i"], g["j"], g["p"]))
    return {int(i): p for i, j, p in t if i == j}, {(int(i), int(j)): p for i, j, p in t if i < j}


def tree(pairs: DataFrame, theta: DataFrame, trees: DataFrame, sequential: bool = False) -> DataFrame:
    """Share of the profile times the probability that all items are present in its dependence tree.

    Each profile is one group: its tree, its probabilities, and its patterns as one matrix. sequential multiplies
    the belief of each item given those before it; that is the same value.
    """
    model = trees.select("gid", "child", "parent", "depth").join(theta.select("gid", "i", "j", "p").groupBy("gid").agg(F.collect_list(F.struct("i", "j", "p")).alias("theta")), "gid")
    # A name and attribute of its own: both sides may stem from one plan.
    model = model.select(F.col("gid").alias("known_gid"), "child", "parent", "depth", "theta")
    kinds = {f.name: f.dataType.simpleString() for f in pairs.schema.fields}

    def run(asked: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        if asked.empty or known.empty:
            return pd.DataFrame({"pid": [], "gid": [], "s_hat": []})
        known = known.sort_values(["depth", "child"], ignore_index=True)
        nodes = [(int(c), None if pd.isna(p) else int(p)) for c, p in zip(known["child"], known["parent"])]
        single, pair = _theta(pd.DataFrame([(t["i"], t["j"], t["p"]) for t in known["theta"].iloc[0]], columns=["i", "j", "p"]))
        place = {v: k for k, (v, _) in enumerate(nodes)}
        matrix = np.zeros((len(asked), len(nodes)), np.int8)
        for r, items in enumerate(asked["items"]):
            matrix[r, [place[int(x)] for x in items]] = 1
        if not sequential:
            p = _all_present(nodes, single, pair, matrix, place)
        else:
            p = np.ones(len(asked))
            for r, items in enumerate(asked["items"]):
                seen, before = np.zeros((1, len(nodes)), np.int8), 1.0
                for x in items:
                    seen[0, place[int(x)]] = 1
                    now = float(_all_present(nodes, single, pair, seen, place)[0])
                    p[r] *= now / before if before > 0 else 0.0
                    before = now
        return pd.DataFrame({"pid": asked["pid"], "gid": asked["gid"], "s_hat": asked["rho"] * p})

    return pairs.groupBy("gid").cogroup(model.groupBy("known_gid")).applyInPandas(run, f"pid {kinds['pid']}, gid {kinds['gid']}, s_hat double")


def tree_local(pairs: DataFrame, theta: DataFrame, information: DataFrame, method: str = "kruskal") -> DataFrame:
    """As tree, but each pattern gets the maximum spanning tree over its own items; the estimate is the product along it."""
    model = theta.join(information, ["gid", "i", "j"], "left").select(F.col("gid").alias("known_gid"), "i", "j", "p", "mi")
    kinds = {f.name: f.dataType.simpleString() for f in pairs.schema.fields}

    def run(asked: pd.DataFrame, known: pd.DataFrame) -> pd.DataFrame:
        single, pair = _theta(known)
        weight = {(int(i), int(j)): round(w, 12) for i, j, w in zip(known["i"], known["j"], known["mi"]) if i < j}
        out = []
        for items in asked["items"]:
            nodes = sorted(int(x) for x in items)
            edges = [(weight[a, b], a, b) for k, a in enumerate(nodes) for b in nodes[k + 1 :]]
            p = 1.0
            for child, parent, _, _ in deptree.rooted(nodes, deptree.spanning(nodes, edges, method)):
                if parent is None:
                    p *= single[child]
                else:
                    p *= pair[min(child, parent), max(child, parent)] / single[parent] if single[parent] > 0 else 0.0
            out.append(p)
        return pd.DataFrame({"pid": asked["pid"], "gid": asked["gid"], "s_hat": asked["rho"] * np.array(out)})

    return pairs.groupBy("gid").cogroup(model.groupBy("known_gid")).applyInPandas(run, f"pid {kinds['pid']}, gid {kinds['gid']}, s_hat double")


def estimate(patterns: DataFrame, profiles: Profiles, method: str = "chain", background: DataFrame | None = None, order: str = "id", tree_method: str = "kruskal") -> DataFrame:
    """pid, gid, s_hat for each pattern (pid, items) and each profile that covers it."""
    pairs = candidates(patterns, profiles.heads)
    if method == "indep":
        return indep(pairs, profiles.theta)
    if method == "chain":
        return chain(pairs, profiles.theta, order)
    if method not in METHODS:
        raise ValueError(f"method is one of {METHODS}")
    information = deptree.mi(profiles.theta, background)
    if method == "tree_local":
        return tree_local(pairs, profiles.theta, information, tree_method)
    return tree(pairs, profiles.theta, deptree.fit(profiles.heads, information, tree_method), method == "tree_sequential")


def pick(estimates: DataFrame, rule: str = "max", heads: DataFrame | None = None, assignment: DataFrame | None = None) -> DataFrame:
    """One estimate for each pattern. max: the largest. similar: the covering profile whose master pattern is most
    like the pattern, that is smallest (ties: smallest gid). own: the profile of the pattern's group (pid, gid)."""
    if rule == "max":
        return estimates.groupBy("pid").agg(F.max("s_hat").alias("s_hat"), F.max_by("gid", F.struct("s_hat", -F.col("gid"))).alias("gid")).select("pid", "gid", "s_hat")
    if rule == "similar":
        sized = estimates.join(small(heads.select("gid", F.size("chi").alias("d"))), "gid")
        return sized.groupBy("pid").agg(F.min_by(F.struct("gid", "s_hat"), F.struct("d", "gid")).alias("m")).select("pid", "m.gid", "m.s_hat")
    if rule == "own":
        return estimates.join(assignment.select("pid", "gid"), ["pid", "gid"]).select("pid", "gid", "s_hat")
    raise ValueError("rule is max, similar or own")


def restored(patterns: DataFrame, picked: DataFrame, on_uncovered: str = "null") -> DataFrame:
    """pid, s_true, s_hat; patterns that no profile covers get null or 0."""
    out = patterns.select("pid", F.col("sup").alias("s_true")).join(picked, "pid", "left")
    return out.fillna(0.0, ["s_hat"]) if on_uncovered == "zero" else out
