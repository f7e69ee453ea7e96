"""One query for each method, variant, baseline and measure, on the given tables.

Estimators and distances are shown on the ``type`` transactions (orders as sets of part types) and some on the 25
``brand`` items, under a deterministic grouping, gid = first item of a pattern, so that a DuckDB statement can state the
same result. Item lists are given as text. Groupings and sweeps over K have no SQL statement; tests hold them against
plain restatements.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilefold.functions.shipping import ship
from profilefold.functions.smoothing import smooth
from profilefold.operators import baselines, coverage, deptree, divergence, explore, grouping, mining, profiles, quality, restore, workloads
from profilefold.plans.staging import staged
from profilefold.sources import baskets as B
from profilefold.streaming import streams

XI = 0.004
_text = lambda c: F.array_join(c, " ")
_r = lambda c: F.round(c, 8)


def _types(spark: SparkSession, sf_dir: str) -> B.Baskets:
    found = workloads.by_order(spark, sf_dir, "p_type")
    return B.Baskets(staged(found.types, "types"), found.items, found.total)


def _named(patterns: DataFrame) -> DataFrame:
    return patterns.select(_text(F.col("items")).alias("items"), "len", "n", _r("sup").alias("sup"))


class Sample:
    """The type (or brand) transactions, their closed patterns, groups by first item, and exact profiles."""

    def __init__(self, spark: SparkSession, sf_dir: str, column: str = "p_type"):
        if column == "p_type":
            self.baskets = _types(spark, sf_dir)
        else:
            found = workloads.by_order(spark, sf_dir, column, XI)
            self.baskets = B.Baskets(staged(found.types, "types"), found.items, found.total)
        self.patterns = staged(workloads.numbered(mining.closed(mining.frequent(self.baskets, XI))), "patterns")
        self.groups = self.patterns.select("items", F.get("items", F.lit(0)).alias("gid"))
        self.assignment = self.patterns.select("pid", F.get("items", F.lit(0)).alias("gid"))
        built = profiles.build(self.baskets.types, self.baskets.total, self.groups)
        self.profiles = profiles.Profiles(staged(built.heads, "heads"), staged(built.theta, "theta"))
        self.background = profiles.background(self.baskets.types, self.baskets.total)

    def named(self, rows: DataFrame, *columns) -> DataFrame:
        return rows.join(self.patterns.select("pid", _text(F.col("items")).alias("items")), "pid").select("items", *columns)


_kept: dict[tuple, object] = {}
TABLES = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def forget() -> None:
    """Drops what queries have prepared, so that the next one starts cold."""
    _kept.clear()


def _once(spark: SparkSession, sf_dir: str, name: str, make: Callable[[], object]):
    """What several queries prepare alike is prepared once for each session and state of the folder's tables."""
    stamps = []
    for t in TABLES:
        path = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{sf_dir}/{t}.parquet")
        fs = path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())
        stamps.append((fs.getFileStatus(path).getModificationTime(), fs.getFileStatus(path).getLen()) if fs.exists(path) else None)
    key = (spark.sparkContext.applicationId, sf_dir, name, *stamps)
    if key not in _kept:
        _kept[key] = make()
    return _kept[key]


def _sample(spark: SparkSession, sf_dir: str, column: str = "p_type") -> Sample:
    return _once(spark, sf_dir, f"sample {column}", lambda: Sample(spark, sf_dir, column))


def tx_type(spark, d):
    b = _types(spark, d)
    return b.types.select(_text(F.col("items")).alias("items"), "w")


def tx_brand(spark, d):
    return workloads.by_order(spark, d, "p_brand").types.select(_text(F.col("items")).alias("items"), "w")


def tx_compact(spark, d):
    """Types after infrequent items are dropped: fewer, heavier rows."""
    b = workloads.by_order(spark, d, "p_brand", 0.16)
    return b.types.select(_text(F.col("items")).alias("items"), "w")


def tx_attrs(spark, d):
    return workloads.attr_rows(spark, d).select(F.array_join("tokens", " ").alias("tokens"), "w")


def items_attrs(spark, d):
    return workloads.attrs(spark, d).items.select("item_id", "item", "n", _r("u").alias("u"))


def item_dictionary(spark, d):
    return workloads.by_order(spark, d, "p_brand").items.select("item_id", "item", "n", _r("u").alias("u"))


def pattern_support(spark, d):
    b = _types(spark, d)
    return _named(mining.support(b, spark.createDataFrame([([1, 2],), ([3],), ([1, 4, 6],), ([1, 2, 3, 4, 5, 6],), ([7],)], "items array<int>")))


def frequent_type(spark, d):
    return _named(mining.frequent(_types(spark, d), XI))


def frequent_brand(spark, d):
    return _named(mining.frequent(workloads.by_order(spark, d, "p_brand", XI), XI, engine="fpgrowth"))


def frequent_entities(spark, d):
    return _named(mining.frequent(workloads.entities(spark, d, 0.01), 0.01))


def closed_entities(spark, d):
    return _named(mining.closed(mining.frequent(workloads.entities(spark, d, 0.01), 0.01)))


def maximal_entities(spark, d):
    return _named(mining.maximal(mining.frequent(workloads.entities(spark, d, 0.01), 0.01)))


def expand_closed_entities(spark, d):
    return _named(mining.expand_closed(mining.closed(mining.frequent(workloads.entities(spark, d, 0.01), 0.01))))


def condensation(spark, d):
    out = baselines.condensation(mining.frequent(workloads.entities(spark, d, 0.01), 0.01))
    return out.withColumns({"closed_ratio": _r("closed_ratio"), "maximal_ratio": _r("maximal_ratio")})


def topk_brand(spark, d):
    return _named(mining.topk(mining.frequent(workloads.by_order(spark, d, "p_brand", XI), XI), 50, 2))


def compared_entities(spark, d):
    """Closed against maximal patterns."""
    patterns = staged(mining.frequent(workloads.entities(spark, d, 0.01), 0.01), "frequent")
    return mining.compared(mining.closed(patterns), mining.maximal(patterns)).select(_text(F.col("items")).alias("items"), "kind")


def rules_type(spark, d):
    b = _types(spark, d)
    out = mining.rules(mining.frequent(b, XI), b.total, 0.3)
    return out.select(_text(F.col("body")).alias("body"), "head", "n", _r("confidence").alias("confidence"), _r("lift").alias("lift"))


def cover_type(spark, d):
    s = _sample(spark, d)
    rows = coverage.contains(s.baskets.types, s.patterns).groupBy("items").agg(F.count("*").alias("types"), F.sum("w").alias("n"))
    return rows.select(_text(F.col("items")).alias("items"), "types", "n")


def union_exact(spark, d):
    s = _sample(spark, d)
    return coverage.union_size(coverage.union(s.baskets.types, s.groups))


def union_bitmap(spark, d):
    """Transactions in each group's union, by compressed bitmaps."""
    s = _sample(spark, d)
    return coverage.union_size(coverage.union(s.baskets.types, s.groups), "bitmap")


def union_sketch(spark, d):
    s = _sample(spark, d)
    return coverage.union_size(coverage.union(s.baskets.types, s.groups), "sketch")


def profile_head(spark, d):
    return _sample(spark, d).profiles.heads.select("gid", _text(F.col("chi")).alias("chi"), "n", _r("rho").alias("rho"), "members")


def profile_theta(spark, d):
    return _sample(spark, d).profiles.theta.select("gid", "i", "j", "n", _r("p").alias("p"))


def profile_joint(spark, d):
    return profiles.joints(_sample(spark, d).profiles.theta).select("gid", "i", "j", *[_r(c).alias(c) for c in ("p11", "p10", "p01", "p00")])


def smooth_theta(spark, d):
    s = _sample(spark, d)
    return s.profiles.theta.join(s.background, ["i", "j"]).select("gid", "i", "j", _r(smooth(F.col("p"), F.col("u"))).alias("p"))


def _halves(s: Sample) -> DataFrame:
    return s.profiles.heads.select("gid", F.when(F.col("gid") <= 3, 1).otherwise(4).alias("new"))


def merge_approx(spark, d):
    s = _sample(spark, d)
    return profiles.merge_approx(s.profiles, _halves(s)).theta.select("gid", "i", "j", _r("p").alias("p"))


def merge_exact(spark, d):
    s = _sample(spark, d)
    return profiles.merge_exact(s.baskets.types, s.baskets.total, s.groups, _halves(s)).theta.select("gid", "i", "j", _r("p").alias("p"))


def mutual_info(spark, d):
    return deptree.mi(_sample(spark, d).profiles.theta).select("gid", "i", "j", _r("mi").alias("mi"))


def dep_tree_gain(spark, d):
    """Sum of mutual information along each profile's tree, by both spanning-tree methods."""
    s = _sample(spark, d)
    information = staged(deptree.mi(s.profiles.theta), "mi")
    part = lambda m: deptree.fit(s.profiles.heads, information, m).groupBy("gid").agg(_r(F.sum("mi")).alias(m), (F.count("*") - 1).alias(f"{m}_edges"))
    return part("kruskal").join(part("prim"), "gid")


def profile_theta_brand(spark, d):
    return _sample(spark, d, "p_brand").profiles.theta.select("gid", "i", "j", "n", _r("p").alias("p"))


def _estimates(spark, d, method: str, column: str = "p_type", **options) -> DataFrame:
    s = _sample(spark, d, column)
    rows = restore.estimate(s.patterns, s.profiles, method, s.background if "tree" in method else None, **options)
    return s.named(rows, "gid", _r("s_hat").alias("s_hat"))


def est_indep(spark, d):
    return _estimates(spark, d, "indep")


def est_chain(spark, d):
    return _estimates(spark, d, "chain")


def est_chain_support_order(spark, d):
    return _estimates(spark, d, "chain", order="support")


def est_indep_brand(spark, d):
    return _estimates(spark, d, "indep", "p_brand")


def est_chain_brand(spark, d):
    return _estimates(spark, d, "chain", "p_brand")


def est_tree(spark, d):
    return _estimates(spark, d, "tree")


def est_tree_sequential(spark, d):
    return _estimates(spark, d, "tree_sequential")


def est_tree_local(spark, d):
    return _estimates(spark, d, "tree_local")


def _picked(spark, d, rule: str) -> DataFrame:
    s = _sample(spark, d)
    picked = restore.pick(restore.estimate(s.patterns, s.profiles, "chain"), rule, s.profiles.heads, s.assignment)
    return s.named(picked, _r("s_hat").alias("s_hat"))


def pick_max(spark, d):
    return _picked(spark, d, "max")


def pick_similar(spark, d):
    return _picked(spark, d, "similar")


def pick_own(spark, d):
    return _picked(spark, d, "own")


def _distance(spark, d, **options) -> DataFrame:
    s = _sample(spark, d)
    rows = divergence.pairwise(s.profiles, s.background, **options)
    return rows.select("gp", "gq", F.round("kl", 7).alias("kl"), _r("gap").alias("gap"))


def kl_combo1(spark, d):
    return _distance(spark, d, combo=1)


def kl_combo2(spark, d):
    return _distance(spark, d, combo=2)


def kl_combo3(spark, d):
    return _distance(spark, d, combo=3)


def kl_combo3_reverse(spark, d):
    return _distance(spark, d, combo=3, direction="high_low")


def kl_single(spark, d):
    return _distance(spark, d, combo="single")


def js_combo3(spark, d):
    return _distance(spark, d, combo=3, measure="js")


def kl_present_only(spark, d):
    return _distance(spark, d, combo=3, outcomes="present")


def support_gap(spark, d):
    return _distance(spark, d, combo="single").select("gp", "gq", "gap")


def overlap_jaccard(spark, d):
    s = _sample(spark, d)
    rows = coverage.overlap(s.baskets.types, s.patterns)
    return rows.select(F.least(_text(F.col("p")), _text(F.col("q"))).alias("p"), F.greatest(_text(F.col("p")), _text(F.col("q"))).alias("q"), _r("jaccard").alias("jaccard"))


def _by_method(spark, d) -> DataFrame:
    s = _sample(spark, d)
    out = None
    for method in ("indep", "chain"):
        picked = restore.pick(restore.estimate(s.patterns, s.profiles, method))
        rows = restore.restored(s.patterns, picked).join(s.patterns.select("pid", "len"), "pid").withColumn("method", F.lit(method))
        out = rows if out is None else out.unionByName(rows)
    return out


def restoration_error(spark, d):
    return quality.restoration_error(_by_method(spark, d), "method").select("method", "patterns", _r("j").alias("j"))


def error_quantiles(spark, d):
    return quality.error_spread(_by_method(spark, d), "method").select("method", *[_r(c).alias(c) for c in ("p50", "p95", "worst", "bias")])


def error_ratio(spark, d):
    return quality.error_ratio(_by_method(spark, d), "chain", "indep").select(_r("chain").alias("chain"), _r("indep").alias("indep"), F.round("ratio", 6).alias("ratio"))


def rollup_error(spark, d):
    return quality.rollup_error(_by_method(spark, d), "method", "len").select("method", "len", "patterns", _r("j").alias("j"))


def compression(spark, d):
    s = _sample(spark, d)
    return quality.compression(s.patterns.count(), s.profiles.heads).withColumn("ratio", _r("ratio"))


def covering_sets(spark, d):
    patterns = mining.frequent(workloads.entities(spark, d, 0.01), 0.01)
    return baselines.covering_sets(patterns, 20).select("rank", _text(F.col("items")).alias("items"), "gain", _r("covered").alias("covered"))


def covering_sets_score(spark, d):
    """How many patterns the three most frequent maximal patterns cover."""
    patterns = mining.frequent(workloads.entities(spark, d, 0.01), 0.01)
    return baselines.score_covering(patterns, mining.topk(mining.maximal(patterns), 3))


def session_baskets(spark, d):
    """Sessions of events with gaps of 30 minutes at most, as sets of event types."""
    return streams.sessions(spark.read.parquet(f"{d}/events.parquet"), "30 minutes").groupBy("items").agg(F.count("*").alias("sessions"), F.sum("events").alias("events"))


def _prepared(spark: SparkSession, sf_dir: str, name: str) -> tuple[B.Baskets, DataFrame]:
    return _once(spark, sf_dir, name, lambda: workloads.prepared(spark, sf_dir, name))


def _dendrogram(spark, d, name: str = "type", K: int = 5, **options) -> tuple[B.Baskets, DataFrame, DataFrame]:
    found, patterns = _prepared(spark, d, name)
    return found, patterns, staged(grouping.agglomerate(found, patterns, K, **options), "dendrogram")


def _groups(spark, d, name: str = "type", K: int = 5, **options) -> DataFrame:
    _, patterns, dendrogram = _dendrogram(spark, d, name, K, **options)
    cut = grouping.cuts(dendrogram, patterns, [K])
    return cut.join(patterns.select("pid", _text(F.col("items")).alias("items")), "pid").select("items", "gid")


def agglomerate_pairs(spark, d):
    return _groups(spark, d)


def agglomerate_combo1(spark, d):
    return _groups(spark, d, combo=1)


def agglomerate_combo2(spark, d):
    return _groups(spark, d, combo=2)


def agglomerate_single(spark, d):
    return _groups(spark, d, combo="single")


def agglomerate_overlap_ties(spark, d):
    return _groups(spark, d, tie="overlap")


def agglomerate_exact_merge(spark, d):
    return _groups(spark, d, merge="exact")


def agglomerate_blocked(spark, d):
    return _groups(spark, d, engine="blocked", blocks=3)


def agglomerate_js(spark, d):
    return _groups(spark, d, measure="js")


def kmeans_type(spark, d):
    found, patterns = _prepared(spark, d, "type")
    return grouping.kmeans(found, patterns, 5, iterations=100).join(patterns.select("pid", _text(F.col("items")).alias("items")), "pid").select("items", "gid")


def dendrogram_type(spark, d):
    return _dendrogram(spark, d, K=1)[2]


def dendrogram_path(spark, d):
    return explore.path(_dendrogram(spark, d, K=1)[2], 0)


def hybrid_type(spark, d):
    found, patterns = _prepared(spark, d, "type")
    groups = baselines.independence_groups(found, patterns, 5)
    return quality.restoration_error(restore.restored(patterns, baselines.hybrid(found, patterns, groups)))


def dendrogram_children(spark, d):
    """The two clusters below the top of the dendrogram."""
    tree = _dendrogram(spark, d, K=1)[2]
    return explore.children(tree, tree.agg(F.max("new_id")).first()[0])


def dendrogram_leaves(spark, d):
    """The patterns below the last but one cluster."""
    tree = _dendrogram(spark, d, K=1)[2]
    return explore.leaves(tree, tree.agg(F.max("new_id") - 1).first()[0])


def agglomerate_sketch(spark, d):
    return _groups(spark, d, union="sketch")


def agglomerate_reverse(spark, d):
    return _groups(spark, d, direction="high_low")


def blocked_error(spark, d):
    """What merging in blocks first costs: the chain estimator's error under either engine."""
    known = _prepared(spark, d, "docs")
    part = lambda **o: workloads.compare(spark, d, "docs", [10, 50], ("chain",), known=known, **o)
    return part().withColumn("engine", F.lit("arrow")).unionByName(part(engine="blocked", blocks=4).withColumn("engine", F.lit("blocked")))


KS = [10, 20, 50, 100]


def _sweep(name: str):
    def query(spark, d):
        return workloads.compare(spark, d, name, KS, known=_prepared(spark, d, name))

    query.__name__ = f"sweep_{name}"
    return query


def _combinations(name: str):
    def query(spark, d):
        return workloads.combinations(spark, d, name, [5, *KS], known=_prepared(spark, d, name))

    query.__name__ = f"combinations_{name}"
    return query


def sensitivity_docs(spark, d):
    return workloads.sensitivity(spark, d, "docs", KS, known=_prepared(spark, d, "docs"))


def directions_docs(spark, d):
    return workloads.directions(spark, d, "docs", KS, known=_prepared(spark, d, "docs"))


def sweep_frequent_docs(spark, d):
    """Errors over all frequent patterns, restored from profiles of the closed ones."""
    found, frequent = _once(spark, d, "frequent docs", lambda: workloads.mined(spark, d, "docs"))
    targets = staged(workloads.numbered(frequent), "targets")
    return workloads.compare(spark, d, "docs", [10, 50], known=_prepared(spark, d, "docs"), targets=targets)


def sweep_quality(spark, d):
    """Errors on the documents of either quality label."""
    parts = [workloads.compare(spark, d, f"quality{q}", [10, 50], ("indep", "chain"), known=_prepared(spark, d, f"quality{q}")) for q in (0, 1)]
    return parts[0].unionByName(parts[1])


def cube_error(spark, d):
    """Errors by method and length, and over either."""
    return quality.cube_error(_by_method(spark, d), "method", "len").select("method", "len", "patterns", _r("j").alias("j"))


#: Workloads of which the closed patterns are a query each.
CLOSED = ("docs", "lines", "attrs", "brand", "name", "user_keys", "page_words", "talk", "signs", "suppliers", "bench_words", "tags")


def _closed(name: str):
    def query(spark, d):
        return _named(_prepared(spark, d, name)[1])

    query.__name__ = f"closed_{name}"
    return query


def subsets_udtf(spark, d):
    """Subsets of up to two items of the closed patterns, by the table function."""
    from profilefold import summary

    summary.register(spark)
    _sample(spark, d).patterns.createOrReplaceTempView("profilefold_closed")
    return spark.sql("SELECT array_join(p.items, ' ') AS items, array_join(s.subset, ' ') AS subset FROM profilefold_closed p, LATERAL profilefold_subsets(p.items, 2) s")


def merge_udaf(spark, d):
    """The merge of groups by the aggregate function: each pair's probability, weighted by the groups' shares."""
    from profilefold import summary

    s = _sample(spark, d)
    moved = s.profiles.theta.join(_halves(s), "gid").join(s.profiles.heads.select("gid", "rho"), "gid")
    total = _halves(s).join(s.profiles.heads.select("gid", "rho"), "gid").groupBy("new").agg(F.sum("rho").alias("total"))
    sums = moved.groupBy("new", "i", "j").agg(summary.mass("p", "rho").alias("mass")).join(F.broadcast(total), "new")
    return sums.select(F.col("new").alias("gid"), "i", "j", _r(F.col("mass") / F.col("total")).alias("p"))


def model_estimates(spark, d):
    """Estimates of the closed patterns from a fitted, stored and reloaded model."""
    from profilefold import summary

    found = _once(spark, d, "model", lambda: summary.Summariser(xi=XI, K=6).fit(_types(spark, d)))
    model = summary.SummaryModel.load(spark, found.save(summary.scratch(spark)))
    return model.estimate(_sample(spark, d).patterns, "chain").join(_sample(spark, d).patterns.select("pid", _text(F.col("items")).alias("items")), "pid").select("items", _r("s_hat").alias("s_hat"))


QUERIES: tuple[Callable[[SparkSession, str], DataFrame], ...] = (
    tx_type, tx_brand, tx_compact, tx_attrs, items_attrs, item_dictionary, pattern_support, frequent_type, frequent_brand, frequent_entities, closed_entities, maximal_entities,
    expand_closed_entities, condensation, compared_entities, topk_brand, rules_type, cover_type, union_exact, union_bitmap, union_sketch, profile_head, profile_theta, profile_joint, smooth_theta, merge_approx, merge_exact,
    mutual_info, dep_tree_gain, est_indep, est_chain, est_chain_support_order, profile_theta_brand, est_indep_brand, est_chain_brand, est_tree, est_tree_sequential, est_tree_local, pick_max, pick_similar, pick_own, kl_combo1, kl_combo2, kl_combo3,
    kl_combo3_reverse, kl_single, js_combo3, kl_present_only, support_gap, overlap_jaccard, restoration_error, error_quantiles, error_ratio, rollup_error, cube_error, compression, covering_sets,
    covering_sets_score, session_baskets, agglomerate_pairs, agglomerate_combo1, agglomerate_combo2, agglomerate_single, agglomerate_overlap_ties, agglomerate_exact_merge, agglomerate_blocked,
    agglomerate_js, agglomerate_sketch, agglomerate_reverse, blocked_error, kmeans_type, dendrogram_type, dendrogram_path, dendrogram_children, dendrogram_leaves, hybrid_type,
    *map(_closed, CLOSED), *map(_sweep, ("type", "brand", "attrs", "lines", "docs")), *map(_combinations, ("docs", "lines", "attrs", "brand")), sensitivity_docs, directions_docs,
    sweep_frequent_docs, sweep_quality, subsets_udtf, merge_udaf, model_estimates,
)


def _shipped(query: Callable[[SparkSession, str], DataFrame]) -> Callable[[SparkSession, str], DataFrame]:
    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        ship(spark)
        return query(spark, sf_dir)

    return run


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {q.__name__: _shipped(q) for q in QUERIES}
