"""The whole method behind two classes: fit a summary to transactions, keep it, and ask it for supports."""

from __future__ import annotations

import uuid
from collections.abc import Iterator
from dataclasses import dataclass, field

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.functions import pandas_udf, udtf

from profilefold.functions.shipping import ship
from profilefold.functions.smoothing import LAMBDA, checked
from profilefold.operators import baselines, deptree, divergence, explore, grouping, mining, profiles, restore
from profilefold.operators.workloads import numbered
from profilefold.plans.staging import shared_dir, staged
from profilefold.sources.baskets import Baskets

TABLES = ("heads", "theta", "trees", "dendrogram", "patterns", "assignment", "items", "types", "background")


@dataclass
class Summariser:
    """xi, K and the choices of the method; fit() mines closed patterns, groups them and builds their profiles."""

    xi: float
    K: int
    combo: int | str = 3
    lam: float = LAMBDA
    merge: str = "approx"
    tie: str = "gap"
    engine: str = "arrow"
    max_len: int | None = None
    strict: bool = True
    options: dict = field(default_factory=dict)

    def __post_init__(self):
        checked(self.lam)
        if not 0 <= self.xi <= 1:
            raise ValueError("xi must lie in [0, 1]")
        if self.K < 1:
            raise ValueError("K is at least 1")
        if self.combo not in divergence.COMBINATIONS:
            raise ValueError(f"combo is one of {divergence.COMBINATIONS}")

    def fit(self, baskets: Baskets) -> SummaryModel:
        spark = baskets.types.sparkSession
        ship(spark)
        baskets = Baskets(staged(baskets.types, "types"), staged(baskets.items, "items"), baskets.total)
        deeper = None if self.max_len is None else self.max_len + 1
        patterns = staged(numbered(mining.closed(mining.frequent(baskets, self.xi, deeper, self.strict), self.max_len)), "patterns")
        m = patterns.count()
        if not m:
            raise ValueError("no pattern is frequent")
        dendrogram = staged(grouping.agglomerate(baskets, patterns, min(self.K, m), self.combo, self.lam, self.tie, self.merge, engine=self.engine, **self.options), "dendrogram")
        return SummaryModel.of(baskets, patterns, dendrogram, min(self.K, m), self.lam)


class SummaryModel:
    """heads, theta, trees, dendrogram, patterns, assignment, items, types, background as DataFrames; total, K, lam."""

    def __init__(self, tables: dict[str, DataFrame], total: int, K: int, lam: float):
        self.tables, self.total, self.K, self.lam = tables, total, K, lam

    def __getattr__(self, name: str) -> DataFrame:
        if name != "tables" and name in self.tables:
            return self.tables[name]
        raise AttributeError(name)

    @classmethod
    def of(cls, baskets: Baskets, patterns: DataFrame, dendrogram: DataFrame, K: int, lam: float) -> SummaryModel:
        assignment = staged(grouping.cuts(dendrogram, patterns, [K]).select("pid", "gid"), "assignment")
        built = profiles.build(baskets.types, baskets.total, patterns.join(assignment, "pid").select("items", "gid"))
        heads, theta = staged(built.heads, "heads"), staged(built.theta, "theta")
        background = staged(profiles.background(baskets.types, baskets.total), "background")
        trees = staged(deptree.fit(heads, deptree.mi(theta, background, lam)), "trees")
        tables = {"heads": heads, "theta": theta, "trees": trees, "dendrogram": dendrogram, "patterns": patterns, "assignment": assignment, "items": baskets.items, "types": baskets.types, "background": background}
        return cls(tables, baskets.total, K, lam)

    @property
    def profiles(self) -> profiles.Profiles:
        return profiles.Profiles(self.heads, self.theta)

    def estimate(self, patterns: DataFrame, method: str = "chain", pick: str = "max", order: str = "id", on_uncovered: str = "null") -> DataFrame:
        """pid, gid, s_hat for patterns (pid, items); what no profile covers gets null or 0. pick own: by the model's assignment."""
        if on_uncovered not in ("null", "zero"):
            raise ValueError("on_uncovered is null or zero")
        ship(patterns.sparkSession)
        found = restore.pick(restore.estimate(patterns, self.profiles, method, self.background, order), pick, self.heads, self.assignment)
        out = patterns.select("pid").join(found, "pid", "left").select("pid", "gid", "s_hat")
        return out.fillna(0.0, ["s_hat"]) if on_uncovered == "zero" else out

    def support(self, *items: str, method: str = "chain") -> float | None:
        """The estimate for one set of named items; None where an item is unknown or no profile holds them all."""
        spark = self.heads.sparkSession
        ids = sorted(r["item_id"] for r in self.items.filter(F.col("item").isin(*items)).collect())
        if len(ids) < len(set(items)):
            return None
        return self.estimate(spark.createDataFrame([(0, ids)], "pid int, items array<int>"), method).first()["s_hat"]

    def cut(self, K: int) -> SummaryModel:
        """The same dendrogram cut into more profiles, rebuilt from the transactions."""
        m = self.patterns.count()
        if not self.K <= K <= m:
            raise ValueError(f"the dendrogram holds cuts of {self.K} to {m} profiles")
        return SummaryModel.of(Baskets(self.types, self.items, self.total), self.patterns, self.dendrogram, K, self.lam)

    def hybrid(self, method: str = "chain") -> DataFrame:
        """Estimates under the baseline's grouping, with pairwise models (pid, gid, s_hat)."""
        found = Baskets(self.types, self.items, self.total)
        return baselines.hybrid(found, self.patterns, baselines.independence_groups(found, self.patterns, self.K, lam=self.lam), method)

    def path(self, pid: int) -> DataFrame:
        return explore.path(self.dendrogram, pid)

    def save(self, path: str) -> str:
        """Parquet tables below ``path``; theta and trees are partitioned by profile. Returns the path."""
        for name in TABLES:
            out = self.tables[name].write.mode("errorifexists")
            (out.partitionBy("gid") if name in ("theta", "trees") else out).parquet(f"{path}/{name}")
        spark = self.heads.sparkSession
        spark.createDataFrame([(int(self.total), self.K, float(self.lam))], "total bigint, K int, lam double").write.parquet(f"{path}/settings")
        return path

    @classmethod
    def load(cls, spark: SparkSession, path: str) -> SummaryModel:
        row = spark.read.parquet(f"{path}/settings").first()
        tables = {name: spark.read.parquet(f"{path}/{name}") for name in TABLES}
        for name in ("theta", "trees"):  # partition values are read as int; ids may be long
            tables[name] = tables[name].withColumn("gid", F.col("gid").cast(tables["heads"].schema["gid"].dataType))
        return cls(tables, row["total"], row["K"], row["lam"])

    def register(self, prefix: str = "summary") -> list[str]:
        """Temp views of the tables (``<prefix>_heads`` and so on), and the functions of register()."""
        register(self.heads.sparkSession)
        for name, df in self.tables.items():
            df.createOrReplaceTempView(f"{prefix}_{name}")
        return [f"{prefix}_{name}" for name in self.tables]


@udtf(returnType="subset array<int>")
class Subsets:
    """Non-empty subsets of an array with up to ``most`` items, in the array's order."""

    def eval(self, items: list[int], most: int) -> Iterator[tuple[list[int]]]:
        from itertools import combinations

        for n in range(1, min(most, len(items or [])) + 1):
            for s in combinations(items, n):
                yield (list(s),)


def _mass(p: pd.Series, rho: pd.Series) -> float:
    return float((p * rho).sum())


def mass(p: str, rho: str):
    """Aggregate: what a pair or single weighs in a merged profile, over its parts."""
    return pandas_udf(_mass, "double")(p, rho)


def tree_marginal(model: SummaryModel):
    """Arrow function of (gid, items): probability that all items are present in the profile's dependence tree.

    The trees and probabilities of the model's profiles are shipped with it; they are bounded by K and the master patterns.
    """
    trees: dict[int, list[tuple[int, int | None]]] = {}
    for r in model.trees.orderBy("gid", "depth", "child").collect():
        trees.setdefault(r["gid"], []).append((r["child"], r["parent"]))
    theta: dict[int, tuple[dict, dict]] = {}
    for r in model.theta.collect():
        single, pair = theta.setdefault(r["gid"], ({}, {}))
        if r["i"] == r["j"]:
            single[r["i"]] = r["p"]
        else:
            pair[r["i"], r["j"]] = r["p"]

    def run(gid: pd.Series, items: pd.Series) -> pd.Series:
        import numpy as np

        out = []
        for g, own in zip(gid, items):
            nodes = trees.get(int(g), [])
            place = {v: k for k, (v, _) in enumerate(nodes)}
            if any(int(x) not in place for x in own):
                out.append(None)
                continue
            asked = np.zeros((1, len(nodes)), np.int8)
            asked[0, [place[int(x)] for x in own]] = 1
            out.append(float(restore._all_present(nodes, *theta[int(g)], asked, place)[0]))
        return pd.Series(out, dtype="float64")

    return pandas_udf(run, "double")


def register(spark: SparkSession) -> None:
    """The table function profilefold_subsets(items, most) for SQL."""
    ship(spark)
    spark.udtf.register("profilefold_subsets", Subsets)


def scratch(spark: SparkSession) -> str:
    """A fresh path in the session's shared folder, for models that need not last."""
    return f"{shared_dir(spark)}/profilefold-{spark.sparkContext.applicationId}/model-{uuid.uuid4().hex}"
