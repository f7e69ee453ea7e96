"""Grouping of patterns into K profiles: agglomeration (three engines) and K-means."""

from __future__ import annotations

from collections.abc import Iterable, Iterator
from functools import cached_property

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark import TaskContext
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from profilefold.functions.smoothing import LAMBDA, checked
from profilefold.operators import coverage, divergence, profiles
from profilefold.operators.clusters import SLICE, Covers, Sketches, merge_loop, rows_of_distances
from profilefold.plans.sizes import small
from profilefold.plans.staging import staged
from profilefold.sources.baskets import Baskets

TIES = ("gap", "overlap", "none")
MERGES = ("approx", "exact")
UNIONS = ("bitmap", "sketch", "sum")
#: Types in one packed block, and hashes that a sketch of a pattern's types keeps.
PACKED, SKETCH = 1 << 13, 1024
#: Patterns from which their first distances are computed by a job of their own.
SPREAD = 512
DENDROGRAM = "step int, left_id int, right_id int, new_id int, kl double, gap double, rho double"
_NAMES = ["step", "left_id", "right_id", "new_id", "kl", "gap", "rho"]


def _cut(types: DataFrame, ids: list[int]) -> DataFrame:
    """Types reduced to the items that patterns use, a list no longer than the dictionary; equal ones are summed."""
    used = F.lit(np.array(ids, np.int32)) if ids else F.array().cast("array<int>")
    return types.select(F.array_intersect("items", used).alias("items"), "w").filter(F.size("items") > 0)


def _packed(types: DataFrame, ids: list[int], patterns: DataFrame, blocks: int) -> DataFrame:
    """block, bits, w: for every block the types that can hold one of its patterns, PACKED of them to a row.

    A pattern's block is its first item modulo blocks, so a type goes to the blocks of its items only. Cutting makes
    many types equal, which are summed; executors pack them: bits is a bitmap over types for each of ids, w their
    weights. No type is left out.
    """
    block = F.explode(F.array_distinct(F.transform("items", lambda i: F.pmod(i, F.lit(blocks))))) if blocks > 1 else F.lit(0)
    cut = _cut(types, ids).select("items", "w", block.alias("block"))
    if blocks > 1:
        own = patterns.select(F.pmod(F.get("items", F.lit(0)), F.lit(blocks)).alias("block"), F.explode("items").alias("i")).groupBy("block").agg(F.collect_set("i").alias("used"))
        cut = cut.join(small(own), "block").select("block", F.array_sort(F.array_intersect("items", "used")).alias("items"), "w")
    cut = cut.groupBy("block", "items").agg(F.sum("w").cast("double").alias("w"))
    known = np.array(ids, np.int64)

    def pack(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held, w, n, now = np.zeros((len(known), PACKED), bool), np.zeros(PACKED), 0, None

        def full() -> pa.RecordBatch:
            size = n + -n % 8
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([np.packbits(held[:, :size], axis=1).tobytes()], pa.binary()), pa.array([w[:size].tobytes()], pa.binary())], ["block", "bits", "w"])

        for batch in batches:
            items, blocks, weights = batch.column("items"), batch.column("block").to_numpy(), batch.column("w").to_numpy()
            slot, ends = np.searchsorted(known, items.flatten().to_numpy()), items.offsets.to_numpy() - items.offsets[0].as_py()
            line, a = np.repeat(np.arange(len(blocks)), np.diff(ends)), 0
            # rows of one block at a time, as many as the packed block has room for
            changes = np.append(np.flatnonzero(np.diff(blocks)) + 1, len(blocks))
            while a < len(blocks):
                if n and (blocks[a] != now or n == PACKED):
                    yield full()
                    held[:], w[:], n = False, 0, 0
                now = blocks[a]
                b = min(changes[np.searchsorted(changes, a, "right")], a + PACKED - n)
                cut = slice(ends[a], ends[b])
                held[slot[cut], n + line[cut] - a], w[n : n + b - a] = True, weights[a:b]
                n, a = n + b - a, b
        if n:
            yield full()

    return cut.sortWithinPartitions("block").mapInArrow(pack, "block int, bits binary, w binary")


def sketched(types: DataFrame, patterns: DataFrame, k: int = SKETCH) -> DataFrame:
    """pid, h, w: hashes and weights of the k types of smallest hash that hold each pattern (patterns: pid, items).

    Tasks keep k for each pattern; partial sketches meet 64 by 64, so no task sees more than 64 k types of a pattern.
    """

    def least(h: np.ndarray, w: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        h, first = np.unique(h, return_index=True)
        return h[:k], w[first][:k]

    def batch_of(rows: dict[int, tuple[np.ndarray, np.ndarray]], task: int) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays(
            [pa.array(list(rows), pa.int32()), pa.array([task] * len(rows), pa.int64()), pa.array([h.tobytes() for h, _ in rows.values()], pa.binary()), pa.array([w.tobytes() for _, w in rows.values()], pa.binary())], ["pid", "task", "h", "w"]
        )

    def part(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: dict[int, tuple[np.ndarray, np.ndarray]] = {}
        for batch in batches:
            pids, hs, ws = batch.column("pid").to_numpy(), batch.column("h").to_numpy().view(np.uint64), batch.column("w").to_numpy()
            for p in np.unique(pids):
                own = pids == p
                old = kept.get(int(p), (np.zeros(0, np.uint64), np.zeros(0)))
                kept[int(p)] = least(np.concatenate([old[0], hs[own]]), np.concatenate([old[1], ws[own]]))
        yield batch_of(kept, TaskContext.get().partitionId())

    def add(g: pd.DataFrame) -> pd.DataFrame:
        h, w = least(np.concatenate([np.frombuffer(x, np.uint64) for x in g["h"]]), np.concatenate([np.frombuffer(x, float) for x in g["w"]]))
        return pd.DataFrame({"pid": [g["pid"].iloc[0]], "task": [g["task"].iloc[0]], "h": [h.tobytes()], "w": [w.tobytes()]})

    held = coverage.contains(types, patterns).join(small(patterns.select("pid", "items")), "items")
    rows = held.select("pid", F.xxhash64("type_id", F.lit(3)).alias("h"), F.col("w").cast("double").alias("w"))
    parts = staged(rows.mapInArrow(part, "pid int, task bigint, h binary, w binary"), "sketches")
    tasks = (parts.agg(F.max("task")).first()[0] or 0) + 1
    while True:
        tasks = -(-tasks // 64)
        parts = staged(parts.withColumn("task", F.floor(F.col("task") / 64).cast("bigint")).groupBy("pid", "task").applyInPandas(add, "pid int, task bigint, h binary, w binary"), "sketches")
        if tasks <= 1:
            return parts.select("pid", "h", "w")


class Inputs:
    """What agglomerations of the same patterns read alike: items in use, their background, packed types. Each is prepared once, when first asked for."""

    def __init__(self, baskets: Baskets, patterns: DataFrame, background: DataFrame | None = None):
        self._baskets, self._patterns, self._background, self._bits = baskets, patterns, background, {}

    @cached_property
    def ids(self) -> list[int]:
        return sorted(r["i"] for r in self._patterns.select(F.explode("items").alias("i")).distinct().collect())

    @cached_property
    def u(self) -> np.ndarray:
        """How often items in use and their pairs occur; taken from ``background`` (of all items) if there is one."""
        place, u = {v: k for k, v in enumerate(self.ids)}, np.zeros((len(self.ids), len(self.ids)))
        known = self._background
        if known is None:
            known = profiles.background(_cut(self._baskets.types, self.ids), self._baskets.total)
        else:
            used = F.broadcast(known.sparkSession.createDataFrame([(i,) for i in self.ids], "i int"))
            known = known.join(used, "i").join(used.withColumnRenamed("i", "j"), "j")
        for r in known.collect():
            u[place[r["i"]], place[r["j"]]] = u[place[r["j"]], place[r["i"]]] = r["u"]
        return u

    def packed(self, blocks: int) -> DataFrame:
        if blocks not in self._bits:
            self._bits[blocks] = staged(_packed(self._baskets.types, self.ids, self._patterns, blocks), "packed")
        return self._bits[blocks]


class _Setting:
    """What merging tasks need besides their rows: background over the items in use, and the loop's options."""

    def __init__(self, ids: list[int], u: np.ndarray, total: float, union: str, merge: str, **loop):
        self.ids, self.u, self.total, self.union, self.merge, self.loop = ids, u, total, union, merge, loop
        self.place = {v: k for k, v in enumerate(ids)}

    def matrix(self, sets: Iterable[Iterable[int]]) -> np.ndarray:
        sets = list(sets)
        out = np.zeros((len(sets), len(self.ids)), bool)
        for r, own in enumerate(sets):
            out[r, [self.place[int(x)] for x in own]] = True
        return out

    def merged(self, g: pd.DataFrame, types: pd.DataFrame, target: int, theta=None, near: np.ndarray | None = None) -> list[tuple]:
        """Merges the clusters of g (items, sup; patterns: the item sets whose transactions they unite; sketch)."""
        chi, covers, rebuild = self.matrix(g["items"]), None, None
        tie = self.loop["tie"]
        exact = self.merge == "exact"
        if self.union == "sketch":
            covers = Sketches([h for h, _ in g["sketch"]], [w for _, w in g["sketch"]], self.total, SKETCH)
        elif self.union == "bitmap" or exact or tie == "overlap":
            held = np.concatenate([np.zeros((len(self.ids), 0), np.uint8), *(np.frombuffer(x, np.uint8).reshape(len(self.ids), -1) for x in types["bits"])], axis=1)
            weights = np.concatenate([np.zeros(0), *(np.frombuffer(x, float) for x in types["w"])])
            bits = np.zeros((len(g), held.shape[1]), np.uint8)
            for r, sets in enumerate(g["patterns"]):
                for own in sets:
                    bits[r] |= np.bitwise_and.reduce(held[[self.place[int(x)] for x in own]], axis=0)
            covers = Covers(bits, weights, self.total)
            if exact:

                def rebuild(slot: int, own: np.ndarray) -> np.ndarray:
                    both, n = np.zeros((len(own), len(own))), 0.0
                    for at in range(0, bits.shape[1], SLICE):
                        w = np.unpackbits(bits[slot, at : at + SLICE]) * weights[8 * at : 8 * (at + SLICE)]
                        here = np.unpackbits(held[own, at : at + SLICE], axis=1).astype(float)
                        both, n = both + (here * w) @ here.T, n + w.sum()
                    return both / max(n, 1e-300)

                if theta is not None:
                    theta = [rebuild(k, np.flatnonzero(chi[k])) if len(sets) > 1 else t for k, (t, sets) in enumerate(zip(theta, g["patterns"]))]
        return merge_loop(chi, g["sup"].to_numpy(float), self.u, covers, target, rebuild=rebuild, theta=theta, near=near, **self.loop)


def _own_rows(rows: pd.DataFrame) -> tuple[pd.DataFrame, pd.DataFrame, np.ndarray | None]:
    """Patterns by pid with their sketches; packed types; the table of first distances if rows carry it."""
    rows = rows.assign(pid=rows["pid"].fillna(-1).astype(int))
    own = rows[rows["kind"] == 0].sort_values("pid", ignore_index=True)
    own["patterns"] = [[x] for x in own["items"]]
    sketch = {r.pid: (np.frombuffer(r.bits, np.uint64), np.frombuffer(r.w, float)) for r in rows[rows["kind"] == 2].itertuples()}
    own["sketch"] = [sketch.get(p, (np.zeros(0, np.uint64), np.zeros(0))) for p in own["pid"]]
    known = rows[rows["kind"] == 3]
    near = None
    if len(known):
        near = np.full((len(own), len(own)), np.inf)
        for r in known.itertuples():
            row = np.frombuffer(r.w, float)
            near[r.pid, r.pid + 1 :] = near[r.pid + 1 :, r.pid] = row
    return own, rows[rows["kind"] == 1], near


def first_distances(patterns: DataFrame, setting: _Setting) -> DataFrame:
    """pid, w: each pattern's distances to all later ones (as bytes), computed by as many tasks as there are cores.

    What is broadcast are the patterns' items; one row of the result has at most 8 bytes for each pattern.
    """
    spark = patterns.sparkSession
    known = spark.sparkContext.broadcast([r["items"] for r in patterns.select("pid", "items").orderBy("pid").collect()])
    m, parts = len(known.value), max(1, min(len(known.value), 4 * spark.sparkContext.defaultParallelism))
    how = {k: setting.loop[k] for k in ("lam", "combo", "direction", "measure")}

    def rows(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ks = [k for part in batch.column("id").to_pylist() for k in range(part, m - 1, parts)]
            for k, row in rows_of_distances(setting.matrix(known.value), setting.u, ks=ks, **how):
                yield pa.RecordBatch.from_arrays([pa.array([k], pa.int32()), pa.array([row.tobytes()], pa.binary())], ["pid", "w"])

    return staged(spark.range(0, parts, 1, parts).mapInArrow(rows, "pid int, w binary"), "distances")


def agglomerate(
    baskets: Baskets, patterns: DataFrame, K: int, combo: int | str = 3, lam: float = LAMBDA, tie: str = "gap", merge: str = "approx", direction: str = "low_high", measure: str = "kl",
    stop: float | None = None, union: str = "bitmap", engine: str = "arrow", blocks: int = 1, inputs: Inputs | None = None,
) -> DataFrame:
    """The dendrogram (step, left_id, right_id, new_id, kl, gap, rho) from single patterns down to K clusters.

    patterns: pid 0..m-1, items, n, sup. arrow: first distances are computed by a job, the loop, which is sequential by
    nature, runs in one task on m sparse models and m^2 distances. dataframe: every step is a query (for small m; no
    overlap ties, no sketches). blocked: patterns are dealt into blocks by their first item, each block is merged by a
    task, and the survivors by one; with one block it is arrow.
    union bitmap: shares of unions are exact, from one bit for each pattern and distinct cut type in the merging task.
    sketch: they are estimated from SKETCH types of each pattern, whatever the number of types. sum: bounded by the sum.
    inputs: those of the same baskets and patterns, if several dendrograms are made of them.
    """
    checked(lam)
    m = patterns.count()
    if not 1 <= K <= max(m, 1):
        raise ValueError("K lies between 1 and the number of patterns")
    for value, known in ((tie, TIES), (merge, MERGES), (union, UNIONS), (engine, ("arrow", "dataframe", "blocked")), (combo, divergence.COMBINATIONS), (measure, ("kl", "js")), (direction, ("low_high", "high_low"))):
        if value not in known:
            raise ValueError(f"{value!r} is none of {known}")
    if union != "bitmap" and (merge == "exact" or (tie == "overlap" and union == "sum")):
        raise ValueError("exact merges and overlaps need the transactions: union is bitmap (or sketch, for overlaps)")
    if engine == "dataframe":
        if tie == "overlap" or union == "sketch":
            raise ValueError("engine dataframe knows the ties gap and none, and the unions bitmap and sum")
        return _by_queries(baskets, patterns, K, combo, lam, tie, merge, direction, measure, stop, union)
    inputs = inputs or Inputs(baskets, patterns)
    setting = _Setting(inputs.ids, inputs.u, float(baskets.total), union, merge, combo=combo, lam=lam, tie=tie, direction=direction, measure=measure, stop=stop)
    if engine == "arrow":
        blocks = 1

    def rows_of(block: F.Column, parts: int, near: bool) -> DataFrame:
        none = F.lit(None)
        shape = lambda df, kind, b, pid=none, items=none, sup=none, bits=none, w=none: df.select(
            b.cast("int").alias("block"), F.lit(kind).alias("kind"), pid.cast("int").alias("pid"), items.cast("array<int>").alias("items"), sup.cast("double").alias("sup"), bits.cast("binary").alias("bits"), w.cast("binary").alias("w")
        )
        out = shape(patterns, 0, block, F.col("pid"), F.col("items"), F.col("sup"))
        if union == "bitmap":
            out = out.unionByName(shape(inputs.packed(parts), 1, F.col("block"), bits=F.col("bits"), w=F.col("w")))
        if union == "sketch":
            known = sketched(baskets.types, patterns).join(small(patterns.select("pid", block.alias("block"))), "pid")
            out = out.unionByName(shape(known, 2, F.col("block"), F.col("pid"), bits=F.col("h"), w=F.col("w")))
        if near and m > SPREAD:
            out = out.unionByName(shape(first_distances(patterns, setting), 3, F.lit(0), F.col("pid"), w=F.col("w")))
        return staged(out, "merging")

    if blocks <= 1:

        def run(g: pd.DataFrame) -> pd.DataFrame:
            own, types, near = _own_rows(g)
            return pd.DataFrame(setting.merged(own, types, K, near=near) if len(own) else [], columns=_NAMES)

        return rows_of(F.lit(0), 1, True).groupBy("block").applyInPandas(run, DENDROGRAM)

    def block(both: pd.DataFrame) -> pd.DataFrame:
        g, types, _ = _own_rows(both)
        target = max(1, int(np.ceil(len(g) * max(K * 4 / m, 0.05))))
        rows = setting.merged(g, types, min(target, len(g))) if len(g) else []
        name = lambda k: int(g["pid"][k]) if k < len(g) else -1 - k  # noqa: E731 - negative: made in this block
        return pd.DataFrame({"block": both["block"].iloc[0], "step": [r[0] for r in rows], "a": [name(r[1]) for r in rows], "b": [name(r[2]) for r in rows], "made": [-1 - r[3] for r in rows], "kl": [r[4] for r in rows], "gap": [r[5] for r in rows], "rho": [r[6] for r in rows]})

    dealt = rows_of(F.pmod(F.get("items", F.lit(0)), F.lit(blocks)), blocks, False)
    first = staged(dealt.groupBy("block").applyInPandas(block, "block int, step int, a int, b int, made int, kl double, gap double, rho double"), "blocks")
    return _second_level(rows_of(F.lit(0), 1, False), first, setting, K, m)


def _second_level(dealt: DataFrame, first: DataFrame, setting: _Setting, K: int, m: int) -> DataFrame:
    """Joins the blocks' merges into one numbering and merges what they left (dendrograms have at most m rows)."""
    rows = first.orderBy("block", "step").toPandas()
    number, out = {}, []
    for r in rows.itertuples():
        pick = lambda x, b=r.block: number[b, x] if x < 0 else x
        number[r.block, r.made] = m + len(out)
        out.append((len(out), pick(r.a), pick(r.b), m + len(out), r.kl, r.gap, r.rho))
    parent = {}
    for _, a, b, new, *_ in out:
        parent[a] = parent[b] = new
    alive = [k for k in range(m + len(out)) if k not in parent]
    top = {}
    for p in range(m):
        k = p
        while k in parent:
            k = parent[k]
        top[p] = k
    place = {k: at for at, k in enumerate(alive)}
    group = [place[top[p]] for p in range(m)]

    def run(both: pd.DataFrame) -> pd.DataFrame:
        own, types, _ = _own_rows(both)
        own["gid"] = [group[p] for p in own["pid"]]
        g = own.groupby("gid").agg(items=("items", lambda x: sorted({int(i) for s in x for i in s})), patterns=("items", list), sketch=("sketch", list)).reset_index()
        rho = dict(zip(own["pid"], own["sup"])) | {r[3]: r[6] for r in out}
        g["sup"] = [rho[alive[k]] for k in g["gid"]]
        parts = []
        for held in g["sketch"]:
            h, at = np.unique(np.concatenate([x for x, _ in held]), return_index=True)
            parts.append((h[:SKETCH], np.concatenate([w for _, w in held])[at][:SKETCH]))
        g["sketch"] = parts
        # The blocks' merges again, on probabilities only; those of merged clusters are let go.
        items, kept = {p: sorted(setting.place[int(x)] for x in i) for p, i in zip(own["pid"], own["items"])}, {}
        take = lambda k: kept.pop(k) if k in kept else (items[k], np.ones((len(items[k]), len(items[k]))))
        for _, a, b, new, *_ in out:
            both_parts = [(rho[a], *take(a)), (rho[b], *take(b))]
            chi = sorted(set(both_parts[0][1]) | set(both_parts[1][1]))
            t = np.zeros((len(chi), len(chi)))
            for w, i, x in both_parts:
                at = np.searchsorted(chi, i)
                t[np.ix_(at, at)] += w * x / (rho[a] + rho[b])
            kept[new] = chi, t
        theta = [take(alive[k])[1] for k in g["gid"]]
        left = setting.merged(g, types, min(K, len(g)), theta)
        name = lambda k: alive[int(g["gid"][k])] if k < len(g) else m + len(out) + k - len(g)
        return pd.DataFrame(out + [(len(out) + s, name(a), name(b), name(n), kl, gp, r) for s, a, b, n, kl, gp, r in left], columns=_NAMES)

    return dealt.groupBy("block").applyInPandas(run, DENDROGRAM)


def _by_queries(baskets: Baskets, patterns: DataFrame, K: int, combo: int | str, lam: float, tie: str, merge: str, direction: str, measure: str, stop: float | None, union: str) -> DataFrame:
    """The same loop with a query for each step: distances by divergence.pairwise, merges by profiles."""
    spark = patterns.sparkSession
    bg = staged(profiles.background(baskets.types, baskets.total), "bg")
    state = profiles.singletons(patterns)
    groups = patterns.select("items", F.col("pid").alias("gid"))
    m, out = patterns.count(), []
    gap = F.round("gap", 9) if tie == "gap" else F.lit(0.0)
    for step in range(m - K):
        # ids grow with every merge, so gp < gq is earlier and later here as well
        near = divergence.pairwise(state, bg, combo, lam, direction, measure).select(F.struct(F.greatest(F.round("kl", 9), F.lit(0.0)).alias("kl"), gap.alias("gap"), "gp", "gq").alias("x")).agg(F.min("x").alias("x")).first()["x"]
        if stop is not None and near["kl"] > stop:
            break
        new = m + step
        moved = F.when(F.col("gid").isin(near["gp"], near["gq"]), F.lit(new)).otherwise(F.col("gid"))
        into = state.heads.select("gid", moved.alias("new"))
        groups = staged(groups.withColumn("gid", moved), "groups")
        merged = profiles.merge_approx(state, into)
        joined = groups.filter(F.col("gid") == new)
        if union == "sum":
            rho = merged.heads.filter(F.col("gid") == new).first()["rho_high"]
        else:
            n = coverage.union_size(coverage.union(baskets.types, joined))
            rho = (n.first()["n"] if not n.isEmpty() else 0) / float(baskets.total)
        theta = merged.theta
        if merge == "exact":
            theta = theta.filter(F.col("gid") != new).unionByName(profiles.build(baskets.types, baskets.total, joined).theta.select("gid", "i", "j", "p"))
        heads = merged.heads.select("gid", "chi", "n", F.when(F.col("gid") == new, F.lit(float(rho))).otherwise(F.col("rho_low")).alias("rho"), "members")
        state = profiles.Profiles(staged(heads, "heads"), staged(theta, "theta"))
        out.append((step, int(near["gp"]), int(near["gq"]), new, float(near["kl"]), float(near["gap"]), float(rho)))
    return spark.createDataFrame(out, DENDROGRAM)


def cuts(dendrogram: DataFrame, patterns: DataFrame, Ks: list[int]) -> DataFrame:
    """K, pid, gid for each wanted number of groups, all from one dendrogram; gid is the cluster's id in it."""
    m = patterns.count()
    ids = patterns.select("pid")

    def run(keys: tuple, g: pd.DataFrame) -> pd.DataFrame:
        rows = g[g["step"] >= 0].sort_values("step")
        parts = []
        for K in Ks:
            up: dict[int, int] = {}
            for r in rows.itertuples():
                if r.step < m - K:
                    up[r.left_id] = up[r.right_id] = r.new_id
            gid = []
            for p in range(m):
                k = p
                while k in up:
                    k = up[k]
                gid.append(k)
            parts.append(pd.DataFrame({"K": K, "pid": np.arange(m), "gid": gid}))
        return pd.concat(parts)

    if dendrogram.isEmpty():
        return ids.crossJoin(F.broadcast(ids.sparkSession.createDataFrame([(k,) for k in Ks], "K int"))).select("K", "pid", F.col("pid").alias("gid"))
    return dendrogram.withColumn("_all", F.lit(1)).groupBy("_all").applyInPandas(run, "K int, pid int, gid int")


def kmeans(baskets: Baskets, patterns: DataFrame, K: int, iterations: int = 10, combo: int | str = 3, lam: float = LAMBDA) -> DataFrame:
    """pid, gid: K-means over single-pattern profiles. Seeds are the K largest supports; a centre is the weighted
    mean of its members' models, and patterns go to the centre of least divergence. K centres are broadcast; patterns
    are assigned in parallel."""
    bg = staged(profiles.background(baskets.types, baskets.total), "bg")
    own = profiles.singletons(patterns)
    seeds = patterns.orderBy(F.desc("n"), "pid").limit(K).select("pid", F.row_number().over(Window.orderBy(F.desc("n"), "pid")).alias("gid"))
    assigned = staged(patterns.select("pid").join(F.broadcast(seeds), "pid").select("pid", "gid"), "assigned")
    members = assigned
    for _ in range(iterations):
        centres = profiles.merge_approx(own, members.select(F.col("pid").alias("gid"), F.col("gid").alias("new")))
        # Numbered apart from the patterns, so that one comparison serves both.
        shift = lambda df: df.withColumn("gid", -F.col("gid") - 1)
        heads = shift(centres.heads.select("gid", "chi", F.col("rho_high").alias("rho"))).unionByName(own.heads.select("gid", "chi", "rho"))
        theta = shift(centres.theta.select("gid", "i", "j", "p")).unionByName(own.theta.select("gid", "i", "j", "p"))
        d = divergence.pairwise(profiles.Profiles(heads, theta), bg, combo, lam, "high_low").filter("gp < 0 and gq >= 0")
        now = staged(d.groupBy(F.col("gq").alias("pid")).agg(F.min(F.struct(F.round("kl", 9).alias("kl"), (-F.col("gp") - 1).alias("gid"))).alias("x")).select("pid", "x.gid"), "assigned")
        same = members.join(now, ["pid", "gid"]).count() == patterns.count()
        members = now
        if same:
            break
    return members.select("pid", "gid")
