"""Distances between profiles: three combinations of Kullback-Leibler divergence, and complements."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilefold.functions.smoothing import LAMBDA, joint, log_ratio, smooth, smooth_joint
from profilefold.operators.profiles import Profiles
from profilefold.plans.sizes import small

COMBINATIONS = (1, 2, 3, "single")
_CELLS = ("p11", "p10", "p01", "p00")


def _grid(chi: F.Column) -> F.Column:
    return F.flatten(F.transform(chi, lambda x: F.transform(F.filter(chi, lambda y: y > x), lambda y: F.struct(x.alias("i"), y.alias("j")))))


def _alone(items: F.Column) -> F.Column:
    return F.transform(items, lambda x: F.struct(x.alias("i"), x.alias("j")))


def terms(combo: int | str, p: str = "chi_p", q: str = "chi_q") -> F.Column:
    """The (i, j) of one comparison: i < j a pair of items, i = j an item by itself.

    1: every pair of the union. 2: pairs of common items, if two or more are common, and the other items alone.
    3: pairs inside either master pattern, and the item of a master pattern that has only one. single: items alone.
    """
    none = F.array().cast("array<struct<i:int,j:int>>")
    union, common = F.array_sort(F.array_union(p, q)), F.array_sort(F.array_intersect(p, q))
    if combo == 1:
        return _grid(union)
    if combo == 2:
        many = F.size(common) > 1
        return F.concat(F.when(many, _grid(common)).otherwise(none), _alone(F.when(many, F.array_except(union, common)).otherwise(union)))
    if combo == 3:
        pairs = F.array_distinct(F.concat(_grid(F.col(p)), _grid(F.col(q))))
        lone = lambda c: F.when(F.size(c) == 1, _alone(F.col(c))).otherwise(none)
        return F.concat(pairs, lone(p), lone(q))
    if combo == "single":
        return _alone(union)
    raise ValueError(f"combo is one of {COMBINATIONS}")


def gap(rho_p: F.Column, rho_q: F.Column) -> F.Column:
    """Difference of two shares relative to the larger."""
    return F.abs(rho_p - rho_q) / F.greatest(rho_p, rho_q)


def pairwise(profiles: Profiles, background: DataFrame, combo: int | str = 3, lam: float = LAMBDA, direction: str = "low_high", measure: str = "kl", outcomes: str = "all") -> DataFrame:
    """gp, gq, kl, gap for every two profiles gp < gq.

    direction low_high: divergence of gp from gq, high_low the other way. measure js: Jensen-Shannon over the same
    terms. outcomes present: only the outcome in which all items of the term occur (diagnostic). Comparing all profiles
    is the method; both sides are bounded by the number of profiles, not by the data.
    """
    h = profiles.heads.select("gid", "chi", "rho")
    left, right = h.select(F.col("gid").alias("gp"), F.col("chi").alias("chi_p"), F.col("rho").alias("rho_p")), h.select(F.col("gid").alias("gq"), F.col("chi").alias("chi_q"), F.col("rho").alias("rho_q"))
    pairs = left.join(small(right), F.col("gp") < F.col("gq")).withColumn("gap", gap(F.col("rho_p"), F.col("rho_q")))
    asked = pairs.select("gp", "gq", F.explode(terms(combo)).alias("t")).select("gp", "gq", F.col("t.i").alias("i"), F.col("t.j").alias("j"))
    theta, bg = small(profiles.theta.select("gid", "i", "j", "p")), small(background)

    def look(rows: DataFrame, gid: str | None, i: str, j: str, name: str) -> DataFrame:
        if gid is None:
            known = bg.select(F.col("i").alias("_i"), F.col("j").alias("_j"), F.col("u").alias(name))
            on = (F.col(i) == F.col("_i")) & (F.col(j) == F.col("_j"))
        else:
            known = theta.select(F.col("gid").alias("_g"), F.col("i").alias("_i"), F.col("j").alias("_j"), F.col("p").alias(name))
            on = (F.col(gid) == F.col("_g")) & (F.col(i) == F.col("_i")) & (F.col(j) == F.col("_j"))
        return rows.join(known, on, "left").drop("_g", "_i", "_j").withColumn(name, F.coalesce(name, F.lit(0.0)))

    for gid, tag in (("gp", "p"), ("gq", "q"), (None, "u")):
        asked = look(look(look(asked, gid, "i", "i", f"{tag}_i"), gid, "j", "j", f"{tag}_j"), gid, "i", "j", f"{tag}_ij")
    j = lambda t: joint(F.col(f"{t}_i"), F.col(f"{t}_j"), F.col(f"{t}_ij"))
    asked = asked.withColumns({t: smooth_joint(j(t), j("u"), lam) for t in ("p", "q")}).withColumns({f"{t}1": smooth(F.col(f"{t}_i"), F.col("u_i"), lam) for t in ("p", "q")})
    a, b = ("p", "q") if direction == "low_high" else ("q", "p")
    if direction not in ("low_high", "high_low"):
        raise ValueError("direction is low_high or high_low")
    cells = _CELLS if outcomes == "all" else _CELLS[:1]

    def distance(x: list[F.Column], y: list[F.Column]) -> F.Column:
        if measure == "js":
            half = [(v + w) / 2 for v, w in zip(x, y)]
            return (distance_kl(x, half) + distance_kl(y, half)) / 2
        return distance_kl(x, y)

    def distance_kl(x: list[F.Column], y: list[F.Column]) -> F.Column:
        return reduce(lambda s, t: s + t, [log_ratio(v, w) for v, w in zip(x, y)])

    two = distance([F.col(a)[c] for c in cells], [F.col(b)[c] for c in cells])
    alone = lambda t: [F.col(f"{t}1"), 1 - F.col(f"{t}1")][: 2 if outcomes == "all" else 1]
    one = distance(alone(a), alone(b))
    summed = asked.groupBy("gp", "gq").agg(F.sum(F.when(F.col("i") < F.col("j"), two).otherwise(one)).alias("kl"))
    return pairs.select("gp", "gq", "gap").join(summed, ["gp", "gq"], "left").select("gp", "gq", F.coalesce("kl", F.lit(0.0)).alias("kl"), "gap")
