"""Which transactions support which patterns, and unions of those sets."""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from profilefold.plans.sizes import few, small
from profilefold.plans.staging import staged

#: Patterns on either side of one comparison of covers.
TILE = 2048
#: Items up to which types are held as rows of a matrix, and numbers in one slice of it.
WIDE, SLICE = 4096, 1 << 21


def contains(types: DataFrame, patterns: DataFrame) -> DataFrame:
    """(type_id, w, items) for each pattern that a type holds, ``items`` being the pattern's.

    Ids run from frequent to rare, so a pattern's last item is its rarest: types are exploded and meet patterns on
    that item only, then containment is tested. Patterns are broadcast while they are few, else the join is shuffled.
    """
    anchored = patterns.select("items", F.element_at("items", -1).alias("anchor"))
    long = types.select("type_id", "w", F.col("items").alias("_all"), F.explode("items").alias("anchor"))
    return long.join(small(anchored), "anchor").filter(F.size(F.array_except("items", "_all")) == 0).select("type_id", "w", "items")


def _slices(batches: Iterator[pa.RecordBatch], known: np.ndarray, width: int) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """(0/1 matrix, weights) over slices of types (items, w): a column for each of the ``known`` item ids, which are sorted."""
    step = max(1, SLICE // max(width, len(known), 1))
    for batch in batches:
        items, weights = batch.column("items"), batch.column("w").to_numpy().astype(float)
        flat, ends = items.flatten().to_numpy().astype(np.int64), items.offsets.to_numpy()
        slot = np.minimum(np.searchsorted(known, flat), len(known) - 1)
        used, line = known[slot] == flat, np.repeat(np.arange(batch.num_rows), np.diff(ends))
        for a in range(0, batch.num_rows, step):
            w = weights[a : a + step]
            x = np.zeros((len(w), len(known)))
            cut = slice(ends[a] - ends[0], ends[min(a + step, batch.num_rows)] - ends[0])
            x[line[cut][used[cut]] - a, slot[cut][used[cut]]] = 1
            yield x, w


def pair_weights(types: DataFrame) -> DataFrame:
    """i, j, n for i <= j: weight of the types that hold both items; pairs that never meet have no row.

    Tasks add up types held as 0/1 matrices and send one sum for each pair; with more than WIDE items, pairs are
    exploded and summed map-side.
    """
    most = WIDE

    def seen(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        found = np.zeros(0, np.int32)
        for batch in batches:
            found = np.union1d(found, batch.column("items").flatten().to_numpy())
            if len(found) > most:  # so many that matrices are not used
                break
        yield pa.RecordBatch.from_arrays([pa.array(found.astype(np.int32))], ["i"])

    ids = [r["i"] for r in types.select("items").mapInArrow(seen, "i int").distinct().limit(WIDE + 1).collect()]
    if len(ids) > WIDE:
        own = F.flatten(F.transform("items", lambda x: F.transform(F.filter("items", lambda y: y >= x), lambda y: F.struct(x.alias("i"), y.alias("j")))))
        return types.select("w", F.explode(own).alias("c")).groupBy("c.i", "c.j").agg(F.sum("w").alias("n"))
    known = np.array(sorted(ids), np.int64)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = np.zeros((len(known), len(known)))
        for x, w in _slices(batches, known, 1) if len(known) else ():
            sums += (x * w[:, None]).T @ x
        i, j = np.nonzero(np.triu(sums))
        yield pa.RecordBatch.from_arrays([pa.array(known[i].astype(np.int32)), pa.array(known[j].astype(np.int32)), pa.array(np.rint(sums[i, j]).astype(np.int64))], ["i", "j", "n"])

    return types.select("items", "w").mapInArrow(run, "i int, j int, n bigint").groupBy("i", "j").agg(F.sum("n").alias("n"))


def weights(types: DataFrame, patterns: DataFrame) -> DataFrame:
    """items, n of each pattern (items, sorted and distinct) that any type holds: the weight of those types.

    Patterns that agree in all but their last item are counted by one product of matrices, so a task's work for a type
    is a multiplication, not a test for each pattern. Patterns that are too many to broadcast, or of more than WIDE
    items, meet types by a join.
    """
    sets = None
    if few(patterns):
        sets = patterns.select("items").toArrow().column("items").combine_chunks()
        ids = np.unique(sets.flatten().to_numpy())
    if sets is None or len(ids) > WIDE:
        return contains(types, patterns).groupBy("items").agg(F.sum("w").alias("n"))
    known, ends, flat = ids.astype(np.int64), sets.offsets.to_numpy(), sets.flatten().to_numpy()
    parts = []
    for k in np.unique(np.diff(ends)):
        rows = np.searchsorted(known, flat[(ends[:-1] - ends[0])[np.diff(ends) == k, None] + np.arange(k)])
        stems, stem = np.unique(rows[:, :-1], axis=0, return_inverse=True)
        at = np.argsort(stem.ravel(), kind="stable")
        parts.append((stems, stem.ravel()[at], rows[at, -1]))
    shared = types.sparkSession.sparkContext.broadcast(parts)
    tile = max(1, SLICE // max(len(known), 1) // 4)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums = [np.zeros(len(last)) for _, _, last in shared.value]
        width = max((min(tile, len(stems)) for stems, _, _ in shared.value), default=1)
        for x, w in _slices(batches, known, width) if len(known) else ():
            for n, (stems, stem, last) in zip(sums, shared.value):
                for a in range(0, len(stems), tile):
                    held = np.repeat(w[:, None], len(stems[a : a + tile]), axis=1)
                    for t in range(stems.shape[1]):
                        held *= x[:, stems[a : a + tile, t]]
                    own = slice(*np.searchsorted(stem, [a, a + tile]))
                    n[own] += (held.T @ x)[stem[own] - a, last[own]]
        for n, (stems, stem, last) in zip(sums, shared.value):
            hit = np.flatnonzero(n)
            items = known[np.concatenate([stems[stem[hit]], last[hit, None]], axis=1)].astype(np.int32)
            for a in range(0, len(hit), 1 << 16):
                part = items[a : a + (1 << 16)]
                lists = pa.ListArray.from_arrays(pa.array(np.arange(len(part) + 1, dtype=np.int32) * part.shape[1]), pa.array(part.ravel()))
                yield pa.RecordBatch.from_arrays([lists, pa.array(np.rint(n[hit[a : a + (1 << 16)]]).astype(np.int64))], ["items", "n"])

    return types.select("items", "w").mapInArrow(run, "items array<int>, n bigint").groupBy("items").agg(F.sum("n").alias("n"))


def union(types: DataFrame, groups: DataFrame) -> DataFrame:
    """Distinct (gid, type_id, items, w): the transactions that support any pattern of a group (groups: items, gid).

    The set of groups is formed inside each type's row before anything moves, by two map-side steps.
    """
    anchored = groups.select("gid", F.col("items").alias("_p"), F.element_at("items", -1).alias("anchor"))
    if not few(groups):  # too many patterns to send to every task: patterns and items meet by a shuffle
        long = types.select("type_id", "w", "items", F.explode("items").alias("anchor"))
        met = long.join(anchored, "anchor").filter(F.size(F.array_except("_p", "items")) == 0)
        return met.select("gid", "type_id", "items", "w").dropDuplicates(["type_id", "gid"])
    by_anchor = anchored.groupBy("anchor").agg(F.collect_list(F.struct("gid", F.col("_p").alias("items"))).alias("posts"))
    long = types.select("type_id", "w", "items", F.explode("items").alias("anchor"))
    hit = long.join(F.broadcast(by_anchor), "anchor").select(
        "type_id", "w", "items",
        F.array_distinct(F.transform(F.filter("posts", lambda p: F.size(F.array_except(p["items"], F.col("items"))) == 0), lambda p: p["gid"])).alias("gids"),
    )
    return hit.select("type_id", "w", "items", F.explode("gids").alias("gid")).dropDuplicates(["type_id", "gid"]).select("gid", "type_id", "items", "w")


def union_size(members: DataFrame, mode: str = "exact") -> DataFrame:
    """gid, n: transactions in each group's union. ``members`` is the result of union().

    exact: sum of weights. bitmap: types of one weight are counted in bitmaps by bucket, times that weight; equal to
    exact where no two types share a place (ids modulo 2^40). sketch: theta sketches of the types of one weight.
    """
    if mode == "exact":
        return members.groupBy("gid").agg(F.sum("w").alias("n"))
    if mode == "bitmap":
        place = F.pmod("type_id", F.lit(2**40))
        return (
            members.groupBy("gid", "w", F.bitmap_bucket_number(place).alias("b")).agg(F.bitmap_count(F.bitmap_construct_agg(F.bitmap_bit_position(place))).alias("n"))
            .groupBy("gid").agg(F.sum(F.col("n") * F.col("w")).alias("n"))
        )
    if mode == "sketch":
        per = members.groupBy("gid", "w").agg(F.theta_sketch_estimate(F.theta_sketch_agg("type_id", F.lit(14))).alias("n"))
        return per.groupBy("gid").agg(F.sum(F.col("n") * F.col("w")).cast("bigint").alias("n"))
    raise ValueError("mode is exact, bitmap or sketch")


def bounds(rho_p: F.Column, rho_q: F.Column) -> tuple[F.Column, F.Column]:
    """What the union's share lies between when only the two shares are known."""
    return F.greatest(rho_p, rho_q), F.least(F.lit(1.0), rho_p + rho_q)


def overlap(types: DataFrame, patterns: DataFrame, tile: int = TILE) -> DataFrame:
    """Jaccard similarity of the supporting transactions of every two patterns that share any: p, q, jaccard.

    Executors hold patterns against their types as 0/1 matrices and send one sum for each pair and task, so nothing
    grows with the patterns in a type. Patterns meet tile by tile, one pass over the types for each pair of tiles.
    """
    spark = types.sparkSession
    sets = [tuple(r["items"]) for r in patterns.select("items").distinct().orderBy("items").collect()]
    tiles = [sets[at : at + tile] for at in range(0, len(sets), tile)]
    shared = [spark.sparkContext.broadcast(t) for t in tiles]
    parts = None
    for a, left in enumerate(shared):
        for b, right in enumerate(shared[a:], a):
            part = types.select("items", "w").mapInArrow(_shared_weight(left, right, a * tile, b * tile), "p int, q int, both bigint")
            parts = part if parts is None else parts.unionByName(part)
    named = spark.createDataFrame(list(enumerate(map(list, sets))), "k int, items array<int>")
    if parts is None:
        return spark.createDataFrame([], "p array<int>, q array<int>, jaccard double")
    sums = staged(parts.groupBy("p", "q").agg(F.sum("both").alias("both")), "overlap")
    own = sums.filter("p = q")
    a, b = (own.select(F.col("p").alias(c), F.col("both").alias(f"n{c}")).join(small(named.select(F.col("k").alias(c), F.col("items").alias(f"items_{c}"))), c) for c in ("p", "q"))
    share = F.col("both") / (F.col("np") + F.col("nq") - F.col("both"))
    return sums.filter("p < q").join(small(a), "p").join(small(b), "q").select(F.col("items_p").alias("p"), F.col("items_q").alias("q"), share.alias("jaccard"))


def _shared_weight(left: Broadcast, right: Broadcast, first: int, second: int) -> Callable:
    """A map over types: weight of the types that hold both patterns, for each pair that has any (p <= q)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        place: dict[int, int] = {}
        for s in (*left.value, *right.value):
            for i in s:
                place.setdefault(i, len(place))
        both = np.zeros((len(left.value), len(right.value)))

        def held(sets: list[tuple[int, ...]], rows: np.ndarray) -> np.ndarray:
            return np.stack([rows[:, [place[i] for i in s]].all(1) for s in sets]).astype(float)

        for batch in batches:
            rows = np.zeros((batch.num_rows, len(place)), bool)
            items = batch.column("items")
            flat, sizes = items.flatten().to_numpy(), np.diff(items.offsets.to_numpy())
            known = np.array([place.get(int(i), -1) for i in flat], np.int64)
            at = np.repeat(np.arange(batch.num_rows), sizes)
            rows[at[known >= 0], known[known >= 0]] = True
            w = batch.column("w").to_numpy().astype(float)
            both += (held(left.value, rows) * w) @ held(right.value, rows).T
        p, q = np.nonzero(both)
        keep = p + first <= q + second
        p, q = p[keep], q[keep]
        yield pa.RecordBatch.from_arrays([pa.array((p + first).astype(np.int32)), pa.array((q + second).astype(np.int32)), pa.array(np.rint(both[p, q]).astype(np.int64))], ["p", "q", "both"])

    return run
