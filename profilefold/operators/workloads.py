"""Transaction sets on the given tables, and the experiments on them."""

from __future__ import annotations

from collections.abc import Callable, Sequence
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from profilefold.operators import grouping, mining, profiles, quality, restore
from profilefold.plans.sizes import BROADCAST_ROWS, small
from profilefold.plans.staging import ranked, staged
from profilefold.sources import baskets as B
from profilefold.sources.baskets import Baskets

#: Rows of two numbers up to which they are sent to every executor, and what one number of several must lie below.
NARROW_ROWS, ONE_NUMBER = 2_000_000, 1 << 62


def _read(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _order_lines(spark: SparkSession, sf_dir: str, column: str) -> DataFrame:
    part = _read(spark, sf_dir, "part").select("p_partkey", column)
    return _read(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey").join(part, F.col("l_partkey") == F.col("p_partkey"), "left")


def by_order(spark: SparkSession, sf_dir: str, column: str, xi: float = 0.0) -> Baskets:
    """Orders as transactions of a part column."""
    return B.from_rows(_order_lines(spark, sf_dir, column), "l_orderkey", column, xi)


def _is(name: str, column: str) -> F.Column:
    return F.concat(F.lit(f"{name}="), F.col(column).cast("string"))


def _kinds(rows: DataFrame, name: str, attributes: dict[str, F.Column]) -> tuple[DataFrame, DataFrame, int]:
    """rows with ``name``, a number of their combination of values in place of the values; (name, tokens) of each, marked
    for broadcast if they are few; a bound above all numbers.

    A combination is numbered once, in a staged table, so that joins and shuffles carry numbers and no text. Numbers
    are its place in its task's file, dealt in turn over the files, so that they stay small.
    """
    values = [v.alias(f"_v{k}") for k, v in enumerate(attributes.values())]
    tokens = [F.concat(F.lit(f"{n}="), F.col(f"_v{k}").cast("string")) for k, n in enumerate(attributes)]
    mark = F.xxhash64(*[F.col(f"_v{k}") for k in range(len(values))], *[F.col(f"_v{k}").isNull() for k in range(len(values))])
    kinds = staged(rows.select(*values).distinct().withColumn("_m", F.monotonically_increasing_id()).withColumn(f"{name}_tokens", F.array(*tokens)), "kinds")
    part, at = F.shiftright("_m", 33), F.col("_m").bitwiseAND((1 << 33) - 1)
    size = kinds.agg(F.max(part).alias("parts"), F.max(at).alias("rows"), F.count("*").alias("n"), F.count_distinct(mark).alias("marks")).first()
    parts = (size["parts"] or 0) + 1
    kinds = kinds.withColumn(name, at * parts + part)
    if size["marks"] == size["n"]:  # no two combinations have the same hash: it tells them apart
        own, same = kinds.select(name, mark.alias("_k")), mark == F.col("_k")
    else:
        own = kinds.select(name, *[F.col(f"_v{k}").alias(f"_k{k}") for k in range(len(values))])
        same = [F.col(f"_v{k}").eqNullSafe(F.col(f"_k{k}")) for k in range(len(values))]
    sent = F.broadcast if size["n"] <= BROADCAST_ROWS else lambda df: df
    coded = rows.select("*", *values).join(sent(own), same).select(*[c for c in rows.columns], name)
    return coded, sent(kinds.select(name, f"{name}_tokens")), ((size["rows"] or 0) + 1) * parts


def attr_rows(spark: SparkSession, sf_dir: str) -> DataFrame:
    """tokens, w: order lines as dense transactions of attribute values; all rows count, as weighted types.

    Lines are counted by the numbers of their tables' combinations, which make one number while they fit; tokens are
    put together for each count, not each line. Lines meet parts and orders that know their customer's combination, so
    they are dealt out once by order; neither side of that join is sorted. Counts of different numbers never have the
    same tokens.
    """
    r = lambda n: _read(spark, sf_dir, n)
    part = lambda column, width: F.floor(F.col(column) / width)
    owners, parts = r("customer").join(r("nation"), F.col("c_nationkey") == F.col("n_nationkey")), r("part")
    asked = (
        (r("lineitem"), "of_line", {
            "flag": F.col("l_returnflag"), "line": F.col("l_linestatus"), "discount": part("l_discount", 0.03), "tax": part("l_tax", 0.03), "quantity": part("l_quantity", 10.0),
            "price": part("l_extendedprice", 20000.0), "shipped": F.year("l_shipdate"),
        }),
        (r("orders"), "of_order", {"status": F.col("o_orderstatus"), "priority": F.col("o_orderpriority"), "ordered": F.year("o_orderdate")}),
        (owners, "of_owner", {"segment": F.col("c_mktsegment"), "region": F.col("n_regionkey"), "balance": F.when(F.col("c_acctbal") < 0, F.lit("neg")).otherwise(F.lit("pos"))}),
        (parts, "of_part", {"type": F.col("p_type"), "size": part("p_size", 10.0)}),
    )
    # Two numbers a row: more rows than usual may be sent to every task.
    narrow = lambda df: F.broadcast if df.count() <= NARROW_ROWS else lambda x: x
    with ThreadPoolExecutor(len(asked) + 2) as pool:  # jobs of their own tables: the small ones run beside the large one
        found, send_owners, send_parts = [pool.submit(_kinds, *x) for x in asked], pool.submit(narrow, owners), pool.submit(narrow, parts)
        (lines, k1, n1), (orders, k2, n2), (owners, k3, n3), (parts, k4, n4) = [x.result() for x in found]
    owners, parts = send_owners.result()(owners.select("c_custkey", "of_owner")), send_parts.result()(parts.select("p_partkey", "of_part"))
    kinds = ((k1, n1), (k4, n4), (k2, n2), (k3, n3))
    orders = orders.select("o_orderkey", "o_custkey", "of_order").join(owners, F.col("o_custkey") == F.col("c_custkey"))
    lines = lines.select("l_orderkey", "l_partkey", "of_line").join(parts, F.col("l_partkey") == F.col("p_partkey"))
    one = n1 * n2 * n3 * n4 < ONE_NUMBER
    if one:
        lines, orders = lines.select("l_orderkey", (F.col("of_line") * n4 + F.col("of_part")).alias("_l")), orders.select("o_orderkey", (F.col("of_order") * n3 + F.col("of_owner")).alias("_o"))
    rows = lines.join(orders.hint("shuffle_hash"), F.col("l_orderkey") == F.col("o_orderkey"))
    if one:
        counted = staged(rows.groupBy((F.col("_l") * (n2 * n3) + F.col("_o")).alias("_all")).agg(F.count("*").alias("w")), "counted")
        for k, n in reversed(kinds):
            counted = counted.select("*", (F.col("_all") % n).alias(k.columns[0])).withColumn("_all", F.expr(f"_all div {n}L"))
    else:
        counted = rows.groupBy("of_line", "of_part", "of_order", "of_owner").agg(F.count("*").alias("w"))
    for k, _ in kinds:
        counted = counted.join(k, k.columns[0])
    return counted.select(B.token_set(F.concat(*[F.col(k.columns[1]) for k, _ in kinds])).alias("tokens"), "w")


def attrs(spark: SparkSession, sf_dir: str, xi: float = 0.0) -> Baskets:
    return B.encode_weighted(staged(attr_rows(spark, sf_dir), "attrs"), xi)


def entities(spark: SparkSession, sf_dir: str, xi: float = 0.0) -> Baskets:
    """Customers as transactions of nation, region, segment and balance sign; nation decides region."""
    rows = _read(spark, sf_dir, "customer").join(_read(spark, sf_dir, "nation"), F.col("c_nationkey") == F.col("n_nationkey"))
    sign = F.when(F.col("c_acctbal") < 0, F.lit("balance=neg")).otherwise(F.lit("balance=pos"))
    return B.encode_weighted(B.from_attributes(rows, [_is("nation", "c_nationkey"), _is("region", "n_regionkey"), _is("segment", "c_mktsegment"), sign]), xi)


def suppliers(spark: SparkSession, sf_dir: str, xi: float = 0.0) -> Baskets:
    """Suppliers as transactions of nation, region and balance sign."""
    rows = _read(spark, sf_dir, "supplier").join(_read(spark, sf_dir, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(_read(spark, sf_dir, "region"), F.col("n_regionkey") == F.col("r_regionkey"))
    sign = F.when(F.col("s_acctbal") < 0, F.lit("balance=neg")).otherwise(F.lit("balance=pos"))
    return B.encode_weighted(B.from_attributes(rows, [_is("nation", "n_name"), _is("region", "r_name"), sign]), xi)


def docs(spark: SparkSession, sf_dir: str, xi: float, quality: int | None = None) -> Baskets:
    """Documents as sets of words; those that ``labels`` marks with a quality, if one is asked for."""
    rows = _read(spark, sf_dir, "documents")
    if quality is not None:
        rows = rows.join(_read(spark, sf_dir, "labels").filter(F.col("quality") == quality).select("doc_id").distinct(), "doc_id", "left_semi")
    return B.from_words(rows, "doc_id", F.col("text"), xi)


def bench_words(spark: SparkSession, sf_dir: str, xi: float) -> Baskets:
    return B.from_words(_read(spark, sf_dir, "benchmark"), "item_id", F.col("text"), xi)


def tags(spark: SparkSession, sf_dir: str, xi: float) -> Baskets:
    """Pages as sets of tag names."""
    names = F.regexp_extract_all("html", F.lit("<([A-Za-z][A-Za-z0-9]*)"), 1)
    rows = _read(spark, sf_dir, "pages").select("page_id", F.explode_outer(names).alias("tag"))
    return B.from_rows(rows, "page_id", F.lower("tag"), xi)


def lines(spark: SparkSession, sf_dir: str, xi: float) -> Baskets:
    """Each line of a document as a session of words."""
    rows = _read(spark, sf_dir, "documents").select("doc_id", F.posexplode(F.split("text", "\n")).alias("at", "line"))
    return B.from_words(rows, F.concat_ws(":", "doc_id", "at"), F.col("line"), xi)


def page_words(spark: SparkSession, sf_dir: str, xi: float) -> Baskets:
    bare = F.regexp_replace("html", r"(?s)<(script|style)[^>]*>.*?</(script|style)>|<[^>]*>|&[a-z]+;", " ")
    return B.from_words(_read(spark, sf_dir, "pages"), "page_id", bare, xi)


def talk(spark: SparkSession, sf_dir: str, xi: float) -> Baskets:
    words = _read(spark, sf_dir, "conversations").select(F.col("conv_id").alias("tid"), F.explode(B.tokens(F.col("text"))).alias("item")).distinct()
    return B.encode(words, _read(spark, sf_dir, "conversations").select("conv_id").distinct().count(), xi)


def user_keys(spark: SparkSession, sf_dir: str, xi: float = 0.0) -> Baskets:
    return B.from_rows(_read(spark, sf_dir, "events"), "user_id", F.get_json_object("props", "$.k"), xi)


def signs(spark: SparkSession, sf_dir: str, xi: float = 0.0, dims: int = 24) -> Baskets:
    rows = _read(spark, sf_dir, "embeddings")
    marks = [F.concat(F.lit(f"{k}"), F.when(F.get("embedding", F.lit(k)) >= 0, F.lit("+")).otherwise(F.lit("-"))) for k in range(dims)]
    return B.encode_weighted(B.from_attributes(rows, marks), xi)


def numbered(patterns: DataFrame) -> DataFrame:
    """Adds pid 0..m-1 by length, then items."""
    return ranked(patterns, [F.col("len"), F.col("items")], "pid", 0).withColumn("pid", F.col("pid").cast("int"))


#: Workload: transactions by ξ, ξ, longest pattern (closedness is tested one item deeper).
SETTINGS: dict[str, tuple[Callable, float, int | None]] = {
    "docs": (docs, 0.4, None),
    "lines": (lines, 0.05, 6),
    "attrs": (attrs, 0.1, None),
    "brand": (lambda s, d, xi: by_order(s, d, "p_brand", xi), 0.004, None),
    "type": (lambda s, d, xi: by_order(s, d, "p_type", xi), 0.004, None),
    "name": (lambda s, d, xi: by_order(s, d, "p_name", xi), 0.002, None),
    "entities": (entities, 0.01, None),
    "suppliers": (suppliers, 0.01, None),
    "user_keys": (user_keys, 0.2, 3),
    "page_words": (page_words, 0.5, 4),
    "talk": (talk, 0.5, 4),
    "signs": (signs, 0.25, None),
    "bench_words": (bench_words, 0.1, 3),
    "tags": (tags, 0.5, None),
    "quality0": (lambda s, d, xi: docs(s, d, xi, 0), 0.4, None),
    "quality1": (lambda s, d, xi: docs(s, d, xi, 1), 0.4, None),
}
METHODS = ("indep", "hybrid", "chain", "tree", "tree_local")
#: Profile ids of several cuts in one table: cut * SHIFT + id in the dendrogram.
SHIFT = 1 << 32


def mined(spark: SparkSession, sf_dir: str, name: str, xi: float | None = None) -> tuple[Baskets, DataFrame]:
    """Transactions and frequent patterns of a workload, one item deeper than its cap."""
    make, default, max_len = SETTINGS[name]
    xi = default if xi is None else xi
    found = make(spark, sf_dir, xi)
    found = Baskets(staged(found.types, "types"), staged(found.items, "items"), found.total)
    return found, staged(mining.frequent(found, xi, None if max_len is None else max_len + 1), "frequent")


def prepared(spark: SparkSession, sf_dir: str, name: str, xi: float | None = None) -> tuple[Baskets, DataFrame]:
    """Transactions and numbered closed patterns of a workload. Mines one item deeper than the cap, so that closedness is true."""
    make, default, max_len = SETTINGS[name]
    if max_len is not None:
        found, frequent = mined(spark, sf_dir, name, xi)
        return found, staged(numbered(mining.closed(frequent, max_len)), "patterns")
    xi = default if xi is None else xi
    found = make(spark, sf_dir, xi)
    found = Baskets(staged(found.types, "types"), staged(found.items, "items"), found.total)
    return found, staged(numbered(mining.closed_mined(found, xi)), "patterns")


def errors(found: Baskets, patterns: DataFrame, groups: DataFrame, method: str, background: DataFrame | None = None, rule: str = "max", order: str = "id") -> DataFrame:
    """pid, s_true, s_hat under groups (pid, gid), with profiles rebuilt exactly."""
    built = profiles.build(found.types, found.total, patterns.join(groups, "pid").select("items", "gid"))
    built = profiles.Profiles(staged(built.heads, "heads"), staged(built.theta, "theta"))
    picked = restore.pick(restore.estimate(patterns, built, method, background, order), rule, built.heads, groups)
    return restore.restored(patterns, picked)


def rebuilt(found: Baskets, patterns: DataFrame, cut: DataFrame) -> profiles.Profiles:
    """Exact profiles of all cuts (K, pid, gid) in one pass over the types."""
    groups = patterns.join(small(cut), "pid").select("items", (F.col("K").cast("bigint") * SHIFT + F.col("gid")).alias("gid"))
    built = profiles.build(found.types, found.total, staged(groups, "groups"))
    return profiles.Profiles(staged(built.heads, "heads"), staged(built.theta, "theta"))


def by_cut(targets: DataFrame, built: profiles.Profiles, method: str, background: DataFrame | None = None) -> DataFrame:
    """method, K, pid, s_true, s_hat: the largest estimate of each target pattern (pid, items, sup) in each cut."""
    found = restore.estimate(targets, built, "chain" if method == "hybrid" else method, background)
    best = found.groupBy(F.floor(F.col("gid") / SHIFT).cast("int").alias("K"), "pid").agg(F.max("s_hat").alias("s_hat"))
    return best.join(small(targets.select("pid", F.col("sup").alias("s_true"))), "pid").select(F.lit(method).alias("method"), "K", "pid", "s_true", "s_hat")


def _measured(spark: SparkSession, name: str, found: Baskets, patterns: DataFrame, Ks: list[int], runs: list[tuple[tuple[str, ...], dict]], targets: DataFrame | None = None) -> DataFrame:
    """workload, run, method, K, patterns, j: the error of each method at each K, for several dendrograms of the same patterns.

    runs: methods and options of grouping.agglomerate of each; ``run`` is its place. What they read alike is prepared
    once, and the cuts of all dendrograms are rebuilt in one pass over the types.
    """
    m = patterns.count()
    if not m:
        return spark.createDataFrame([], "workload string, run int, method string, K int, patterns bigint, j double")
    Ks = sorted({min(K, m) for K in Ks})
    bg = staged(profiles.background(found.types, found.total), "bg")
    inputs, cut = grouping.Inputs(found, patterns, bg), None
    for run, (_, options) in enumerate(runs):
        dendrogram = staged(grouping.agglomerate(found, patterns, min(Ks), inputs=inputs, **options), "dendrogram")
        # A cut's place among all of them stands for its K until errors are summed.
        part = grouping.cuts(dendrogram, patterns, Ks).withColumn("K", (F.array_position(F.lit(Ks), F.col("K")) - 1 + run * len(Ks)).cast("int"))
        cut = part if cut is None else cut.unionByName(part)
    built, rows = rebuilt(found, patterns, staged(cut, "cuts")), None
    for method in dict.fromkeys(x for methods, _ in runs for x in methods):
        asked = [run for run, (methods, _) in enumerate(runs) if method in methods]
        own = built
        if len(asked) < len(runs):
            of = F.floor(F.floor(F.col("gid") / SHIFT) / len(Ks)).isin(asked)
            own = profiles.Profiles(built.heads.filter(of), built.theta.filter(of))
        part = by_cut(patterns if targets is None else targets, own, method, bg)
        rows = part if rows is None else rows.unionByName(part)
    errors = quality.restoration_error(rows, "method", "K")
    return errors.select(F.lit(name).alias("workload"), F.floor(F.col("K") / len(Ks)).cast("int").alias("run"), "method", F.get(F.lit(Ks), F.col("K") % len(Ks)).alias("K"), "patterns", "j")


def _labelled(measured: DataFrame, label: str, values: Sequence) -> DataFrame:
    """workload, K, patterns, j and, in place of the run, its label."""
    return measured.select("workload", "K", "patterns", "j", F.get(F.lit(list(values)), F.col("run")).alias(label))


def compare(
    spark: SparkSession, sf_dir: str, name: str, Ks: list[int], methods: tuple[str, ...] = METHODS, combo: int | str = 3, lam: float = 0.01, xi: float | None = None,
    known: tuple[Baskets, DataFrame] | None = None, targets: DataFrame | None = None, **options,
) -> DataFrame:
    """workload, method, K, patterns, j: the error of each method at each K, all cuts of two dendrograms.

    indep and hybrid are cut from the dendrogram of single items, the others from that of ``combo``. targets: patterns
    (pid, items, sup) to restore, the closed ones if not given. options go to grouping.agglomerate.
    """
    found, patterns = known or prepared(spark, sf_dir, name, xi)
    kinds = (("single", tuple(x for x in methods if x in ("indep", "hybrid"))), (combo, tuple(x for x in methods if x not in ("indep", "hybrid"))))
    runs = [(own, {"combo": kind, "lam": lam, **options}) for kind, own in kinds if own]
    return _measured(spark, name, found, patterns, Ks, runs, targets).drop("run")


def combinations(spark: SparkSession, sf_dir: str, name: str, Ks: list[int], lam: float = 0.01, known: tuple[Baskets, DataFrame] | None = None) -> DataFrame:
    """workload, combo, K, patterns, j with the chain estimator, for the three combinations."""
    found, patterns = known or prepared(spark, sf_dir, name)
    combos = (1, 2, 3)
    return _labelled(_measured(spark, name, found, patterns, Ks, [(("chain",), {"combo": combo, "lam": lam}) for combo in combos]), "combo", combos)


def sensitivity(spark: SparkSession, sf_dir: str, name: str, Ks: list[int], lams: tuple[float, ...] = (0.1, 0.01, 0.001), known: tuple[Baskets, DataFrame] | None = None) -> DataFrame:
    """workload, lam, K, patterns, j of the chain estimator for several shares of the background."""
    found, patterns = known or prepared(spark, sf_dir, name)
    return _labelled(_measured(spark, name, found, patterns, Ks, [(("chain",), {"lam": lam}) for lam in lams]), "lam", lams)


def directions(spark: SparkSession, sf_dir: str, name: str, Ks: list[int], known: tuple[Baskets, DataFrame] | None = None) -> DataFrame:
    """workload, direction, K, patterns, j of the chain estimator with the divergence taken either way."""
    found, patterns = known or prepared(spark, sf_dir, name)
    ways = ("low_high", "high_low")
    return _labelled(_measured(spark, name, found, patterns, Ks, [(("chain",), {"direction": way}) for way in ways]), "direction", ways)
