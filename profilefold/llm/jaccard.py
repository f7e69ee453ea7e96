"""N-gram Jaccard join: documents whose sets of word shingles overlap by a share of their union.

The join is size-aware. A light set (few shingles) lists its subsets: every subset left by deleting as many
shingles as a link can lack; linked sets share one of them. A heavy set posts its rarest shingles, as many as
guarantee a shared one, and the inverted lists are scanned. The boundary between both is set by cost, from the
sizes of all sets and the estimated length of the lists. Rarity is read from a count sketch over all shingles of
all documents; any fixed order is exact, a good one keeps lists short.

Equal sets are one class throughout. Lists with the same members are scanned once: sizes and parity bits, which can
only err towards keeping, leave the pairs that may be linked. Within each component of those, sets are held against
each other exactly, in blocks; only a spanning forest of the links leaves a task.
"""

from __future__ import annotations

import math
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
import xxhash
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import components, stored, table
from .textops import ASCII_LOWER, mix, pieces, release, window_hashes, word_hashes

PIECE = 4_000_000
#: Counters of the sketch, and counters in one block of it.
SKETCH, SKETCH_BLOCK = 1 << 20, 1 << 16
#: Classes of a list, and shingles of their sets, that one task holds from each side.
BLOCK, BLOCK_SHINGLES = 512, 1 << 21
#: Subsets that a light set may list; larger sets are heavy, whatever the cost.
MOST_SUBSETS = 10_000
#: Bits of a set's parity, and the columns that hold them.
PARITY = 1024
BITS = [f"p{i}" for i in range(PARITY // 64)]
#: Sets of more shingles than WIDE_FROM have so many bits besides; those are looked at only where the others kept a pair.
WIDE, WIDE_FROM = 8192, 2000
#: Postings of one signature from which they are counted by several tasks; found on one posting in SAMPLE.
HOT, SAMPLE = 4096, 16
#: Rows up to which a side (two or three longs a row) is broadcast; beyond, the join is shuffled.
BROADCAST_ROWS = 1_000_000


def shingle_set(text: bytes | None, k: int) -> np.ndarray:
    """Sorted distinct hashes of a text's k-word shingles; fewer words are one shingle, no word is the empty set."""
    words = (text or b"").translate(ASCII_LOWER).split()
    if not words:
        return np.zeros(0, np.uint64)
    return np.unique(window_hashes(word_hashes(words), min(k, len(words))))


def _class_of(shingles: np.ndarray) -> tuple[int, int]:
    d = xxhash.xxh3_128_intdigest(shingles.tobytes())
    return (d >> 64) - (1 << 63), (d & (1 << 64) - 1) - (1 << 63)


def parity(shingles: np.ndarray, bits: int = PARITY) -> np.ndarray:
    """Bits of how often each bucket of hashes occurs, modulo 2. Two sets' bits differ in no more places than the sets."""
    n = np.bincount((mix(shingles + np.uint64(0x7A57)) & np.uint64(bits - 1)).astype(np.int64), minlength=bits) & 1
    return np.packbits(n.astype(np.uint8)).view(np.int64)


def runs(batches: Iterator[pa.RecordBatch], key: str) -> Iterator[dict[str, np.ndarray]]:
    """Consecutive rows of equal key, across batches, as arrays by column. Rows must come sorted by key."""
    held: list[dict[str, np.ndarray]] = []
    for batch in batches:
        if not batch.num_rows:
            continue
        columns = {}
        for name in batch.schema.names:
            c = batch.column(name)
            columns[name] = np.array(c.to_pylist() + [None], object)[:-1] if pa.types.is_binary(c.type) else c.to_numpy(zero_copy_only=False)
        keys = columns[key]
        cuts = [0, *(np.flatnonzero(keys[1:] != keys[:-1]) + 1).tolist(), len(keys)]
        for a, b in zip(cuts[:-1], cuts[1:]):
            if held and held[0][key][0] != keys[a]:
                yield held[0] if len(held) == 1 else {k: np.concatenate([h[k] for h in held]) for k in held[0]}
                held = []
            held.append({k: v[a:b] for k, v in columns.items()})
    if held:
        yield {k: np.concatenate([h[k] for h in held]) for k in held[0]}


def edges(solved: Iterator[tuple[dict[str, np.ndarray], np.ndarray]]) -> Iterator[pa.RecordBatch]:
    """(a1, a2, b1, b2) for each member of a group whose root is another one, many groups to a batch."""

    def packed() -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in zip(*out)], ["a1", "a2", "b1", "b2"])

    out, held = [], 0
    for g, root in solved:
        hit = np.flatnonzero((root >= 0) & (root != np.arange(len(root))))
        if len(hit):
            out.append((g["d1"][hit], g["d2"][hit], g["d1"][root[hit]], g["d2"][root[hit]]))
            held += len(hit)
            if held > 20_000:
                yield packed()
                out, held = [], 0
    if out:
        yield packed()
    release()


def _texts(batch: pa.RecordBatch) -> Iterator[tuple[int, bytes | None]]:
    for at, texts in pieces(batch.column("text"), PIECE):
        for i, t in enumerate(texts):
            yield at + i, t


class Order:
    """The global order of shingles: sketched count, then hash."""

    def __init__(self, counts: np.ndarray):
        self.counts = counts

    def rarest(self, shingles: np.ndarray, n: int) -> np.ndarray:
        return shingles[np.argsort(self.counts[(shingles % np.uint64(len(self.counts))).astype(np.int64)], kind="stable")[:n]]


def lacking(n: int, percent: int) -> int:
    """Shingles of a set of n that a linked set can lack at most: the overlap is at least percent of n."""
    return n - -(-percent * n // 100)


def light_cost(n: int, percent: int) -> int:
    return sum(math.comb(n, k) for k in range(lacking(n, percent) + 1))


def boundary(sizes: dict[int, int], list_length: float, percent: int, most: int = 60) -> int:
    """Largest light size with the least total of subsets listed and postings scanned; no set lists over MOST_SUBSETS."""
    least, best = math.inf, 0
    for b in range(0, most + 1):
        if light_cost(b, percent) > MOST_SUBSETS:
            break
        cost = 0.0
        for n, sets in sizes.items():
            if n <= b:
                cost += sets * light_cost(n, percent)
            if n > b or 100 * n >= percent * (b + 1):
                cost += sets * (lacking(n, percent) + 1) * list_length
        if cost < least:
            least, best = cost, b
    return best


@lru_cache(maxsize=256)
def _deletions(n: int, k: int) -> np.ndarray:
    return np.array(list(combinations(range(n), k)), np.int64).reshape(math.comb(n, k), k)


def signatures(shingles: np.ndarray, light: int, percent: int, order: Order) -> np.ndarray:
    """What a set posts: hashes of its subsets if light, its rarest shingles if a heavy set can be its partner."""
    n, out = len(shingles), []
    if not lacking(n, percent) and 100 * n < percent * (n + 1):
        return np.zeros(0, np.uint64)  # so small that only equal sets can be linked
    if n <= light:
        parts = mix(shingles + np.uint64(0x51ED27))
        total = parts.sum(dtype=np.uint64, keepdims=True)
        for k in range(lacking(n, percent) + 1):
            out.append(mix(total - parts[_deletions(n, k)].sum(axis=1, dtype=np.uint64) + np.uint64(n - k)))
    if n > light or 100 * n >= percent * (light + 1):
        out.append(mix(order.rarest(shingles, lacking(n, percent) + 1) + np.uint64(0xA11CE)))
    return np.concatenate(out) if out else np.zeros(0, np.uint64)


def possible(n: np.ndarray, bits: np.ndarray, left: np.ndarray, right: np.ndarray, percent: int, wide: np.ndarray | None = None) -> np.ndarray:
    """For each set the smallest index it could be linked with over chains of possible links, or -1 if it has none.

    A link needs sizes within percent of each other, and at most as many unshared shingles as parities differ.
    """
    if len(n) == 2 and wide is None:  # most lists
        x, y = int(n[0]), int(n[1])
        total = x + y
        apart = int(np.bitwise_count((bits[0] ^ bits[1]).view(np.uint64)).sum()) if 100 * min(x, y) >= percent * max(x, y) else total
        return np.array([0, 0] if apart <= total - 2 * -(-percent * total // (100 + percent)) and apart < total else [-1, -1])
    root, a, b = np.arange(len(n)), np.flatnonzero(left), np.flatnonzero(right)
    ends: list[tuple[np.ndarray, np.ndarray]] = []
    for at in range(0, len(a), 128):
        own = a[at : at + 128]
        apart = np.bitwise_count((bits[own][:, None, :] ^ bits[b][None, :, :]).view(np.uint64)).sum(2, dtype=np.int64)
        total = n[own][:, None] + n[b][None, :]
        # intersection >= percent / (100 + percent) of the total, so the sets differ in total - 2 * that at most
        unlike = total - 2 * -(-percent * total // (100 + percent))
        fits = (apart <= unlike) & (100 * np.minimum(n[own][:, None], n[b][None, :]) >= percent * np.maximum(n[own][:, None], n[b][None, :])) & (own[:, None] != b[None, :])
        i, j = np.nonzero(fits)
        ends.append((own[i], b[j]))
    i, j = (np.concatenate(x) for x in zip(*ends)) if ends else (np.zeros(0, int), np.zeros(0, int))
    if wide is not None and len(i):
        has = np.array([w is not None for w in wide])
        more = np.stack([np.frombuffer(w, np.uint64) if w is not None else np.zeros(WIDE // 64, np.uint64) for w in wide])
        keep = np.ones(len(i), bool)
        for at in range(0, len(i), 4096):
            a, b = i[at : at + 4096], j[at : at + 4096]
            total = n[a] + n[b]
            keep[at : at + 4096] = ~(has[a] & has[b]) | (np.bitwise_count(more[a] ^ more[b]).sum(1, dtype=np.int64) <= total - 2 * -(-percent * total // (100 + percent)))
        i, j = i[keep], j[keep]
    while True:
        low = np.minimum(root[i], root[j])
        new = root.copy()
        np.minimum.at(new, i, low)
        np.minimum.at(new, j, low)
        new = new[new]
        if (new == root).all():
            break
        root = new
    some = np.zeros(len(n), bool)
    some[i] = some[j] = True
    return np.where(some, root, -1)


def forest(sets: list[np.ndarray], left: np.ndarray, right: np.ndarray, percent: int) -> np.ndarray:
    """Smallest linked index of each set, over links between a set of ``left`` and one of ``right`` (index arrays).

    A set is held only against sets that are not yet in its component.
    """
    root = np.arange(len(sets))
    size = np.fromiter(map(len, sets), np.int64, len(sets))
    flat = np.unique(np.concatenate(sets), return_inverse=True)[1]
    start = np.cumsum(size) - size
    mark = np.zeros(int(flat.max(initial=-1)) + 1, bool)
    for i in left:
        own = right[(root[right] != root[i]) & (100 * size[right] >= percent * size[i]) & (percent * size[right] <= 100 * size[i])]
        if not len(own):
            continue
        mine = flat[start[i] : start[i] + size[i]]
        mark[mine] = True
        at = np.cumsum(size[own]) - size[own]
        token = flat[np.repeat(start[own] - at, size[own]) + np.arange(int(size[own].sum()))]
        both = np.add.reduceat(mark[token], at, dtype=np.int64)
        mark[mine] = False
        hit = own[100 * both >= percent * (size[own] + size[i] - both)]
        if len(hit):
            joined = np.unique(np.append(root[hit], root[i]))
            root[np.isin(root, joined)] = joined[0]
    return root


def _sum_sketch(parts: DataFrame) -> np.ndarray:
    """Adds the tasks' sketches block by block, 64 at a time, and returns the sum (its size is fixed)."""

    def add(g: pd.DataFrame) -> pd.DataFrame:
        total = np.zeros(SKETCH_BLOCK, np.int64)
        for blob in g["blob"]:
            total += np.frombuffer(zlib.decompress(blob), np.int64)
        return pd.DataFrame({"block": [g["block"].iloc[0]], "task": [g["task"].iloc[0]], "blob": [zlib.compress(total.tobytes(), 1)]})

    tasks = (parts.agg(F.max("task")).first()[0] or 0) + 1
    while True:
        tasks = -(-tasks // 64)
        parts = parts.withColumn("task", F.floor(F.col("task") / 64).cast("bigint")).groupBy("block", "task").applyInPandas(add, "block int, task bigint, blob binary")
        if tasks <= 1:
            break
        parts = stored(parts, "sketch")
    out = np.zeros(SKETCH, np.int64)
    for r in parts.collect():
        out[r["block"] * SKETCH_BLOCK : (r["block"] + 1) * SKETCH_BLOCK] = np.frombuffer(zlib.decompress(r["blob"]), np.int64)
    return out


def _summary(docs: DataFrame, k: int) -> tuple[DataFrame, np.ndarray]:
    """doc_id, key, n, d1, d2, p0.. of every row (d1, d2: the class of its set; p0..: its parity), and the summed sketch."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sketch = np.zeros(SKETCH, np.int64)
        for batch in batches:
            ids, keys, out, pending, waiting, wide = batch.column("doc_id"), batch.column("key"), [], [], 0, []
            for _, text in _texts(batch):
                s = shingle_set(text, k)
                out.append((len(s), *_class_of(s), *parity(s).tolist()))
                wide.append(parity(s, WIDE).tobytes() if len(s) > WIDE_FROM else None)
                pending.append(s)
                waiting += len(s)
                if waiting > 500_000:
                    sketch += np.bincount((np.concatenate(pending) % np.uint64(SKETCH)).astype(np.int64), minlength=SKETCH)
                    pending, waiting = [], 0
            if pending:
                sketch += np.bincount((np.concatenate(pending) % np.uint64(SKETCH)).astype(np.int64), minlength=SKETCH)
            n = len(out)
            a = np.array(out, np.int64).reshape(n, 3 + len(BITS))
            none = pa.nulls(n, pa.int32())
            yield pa.RecordBatch.from_arrays([ids, keys, *(pa.array(a[:, c]) for c in range(3 + len(BITS))), pa.array(wide, pa.binary()), none, pa.nulls(n, pa.int64()), pa.nulls(n, pa.binary())], names)
        task = TaskContext.get().partitionId()
        for b in range(SKETCH // SKETCH_BLOCK):
            own = sketch[b * SKETCH_BLOCK : (b + 1) * SKETCH_BLOCK]
            if own.any():
                yield pa.RecordBatch.from_arrays([*(pa.nulls(1, pa.int64()) for _ in range(5 + len(BITS))), pa.nulls(1, pa.binary()), pa.array([b], pa.int32()), pa.array([task], pa.int64()), pa.array([zlib.compress(own.tobytes(), 1)], pa.binary())], names)

    names = ["doc_id", "key", "n", "d1", "d2", *BITS, "wide", "block", "task", "blob"]
    both = stored(docs.mapInArrow(run, "doc_id bigint, key bigint, n bigint, d1 bigint, d2 bigint, " + "".join(f"{b} bigint, " for b in BITS) + "wide binary, block int, task bigint, blob binary"), "summary")
    return both.filter("block is null").drop("block", "task", "blob"), _sum_sketch(both.filter("block is not null").select("block", "task", "blob"))


def bounded(side: DataFrame) -> DataFrame:
    """A side to join, broadcast only where it has few enough rows."""
    return F.broadcast(side) if side.limit(BROADCAST_ROWS + 1).count() <= BROADCAST_ROWS else side


def _labelled(pairs: DataFrame) -> DataFrame:
    """d1, d2, component of every class in some pair (a1, a2, b1, b2)."""
    ends = lambda c: F.struct(F.col(f"{c}1").alias("d1"), F.col(f"{c}2").alias("d2")).alias(c)
    pairs = stored(pairs.select(ends("a"), ends("b")), "pairs")
    nodes = pairs.select(F.col("a").alias("id")).unionByName(pairs.select(F.col("b").alias("id"))).distinct()
    return components(nodes, pairs).select(F.col("id.d1").alias("d1"), F.col("id.d2").alias("d2"), "component")


def _sized(groups: DataFrame, classes: DataFrame) -> DataFrame:
    """Members of groups with the size of their group: classes, or what their sets take if that is more."""
    known = groups.join(classes.select("d1", "d2", "n"), ["d1", "d2"])
    size = F.greatest(F.count("*"), F.ceil(F.sum("n") * BLOCK / BLOCK_SHINGLES))
    return stored(groups.join(known.groupBy("component").agg(size.alias("size")), "component"), "groups")


def _lists(posted: DataFrame) -> DataFrame:
    """sig, d1, size, x1, x2 of every list of two classes or more: its length, and a fingerprint of its members.

    Most lists come from one shuffle by signature and a window over it. Long lists are dealt by signature and class:
    their parts are counted apart, and what they sum to is joined back.
    """
    marks = lambda: {"size": F.count("*"), "x1": F.bit_xor(F.xxhash64("d1")), "x2": F.bit_xor(F.xxhash64("d1", F.lit(5)))}
    long = stored(posted.filter(F.pmod(F.xxhash64("d1", F.lit(13)), F.lit(SAMPLE)) == 0).groupBy("sig").agg(F.count("*").alias("n")).filter(F.col("n") >= max(1, HOT // SAMPLE)).select("sig"), "long")
    own = Window.partitionBy("sig")
    if long.isEmpty():
        return posted.repartition("sig").dropDuplicates(["sig", "d1"]).withColumns({k: v.over(own) for k, v in marks().items()}).filter("size > 1")
    side = bounded(long)
    short = posted.join(side, "sig", "left_anti").repartition("sig").dropDuplicates(["sig", "d1"]).withColumns({k: v.over(own) for k, v in marks().items()})
    parts = stored(posted.join(side, "sig", "left_semi").dropDuplicates(["sig", "d1"]), "parts")
    whole = parts.groupBy("sig").agg(*(v.alias(k) for k, v in marks().items()))
    return short.unionByName(parts.join(bounded(stored(whole, "whole")), "sig")).filter("size > 1")


def _solve(docs: DataFrame, k: int, percent: int) -> tuple[DataFrame, DataFrame]:
    """The rows of docs (columns doc_id, text, key) with their classes, and component_id, c1, c2 of each class (d1, d2)
    that repeats or has links; c1, c2 name the component."""
    spark = docs.sparkSession
    source = docs.select(F.col("doc_id").cast("bigint").alias("doc_id"), F.col("text").cast("binary").alias("text"), F.col("key").cast("bigint").alias("key"))
    rows, counts = _summary(source, k)
    sizes = {int(r["n"]): r["sets"] for r in rows.filter("n > 0").groupBy(F.least("n", F.lit(100)).alias("n")).agg(F.count("*").alias("sets")).collect()}
    total = int(counts.sum())
    list_length = max(1.0, float((counts.astype(float) ** 2).sum()) / total - total / SKETCH) if total else 1.0
    light = boundary(sizes, list_length, percent)
    order = spark.sparkContext.broadcast(Order(np.minimum(counts, np.iinfo(np.int32).max).astype(np.int32)))

    def post(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        seen: set[tuple[int, int]] = set()  # a class posts once in a task
        for batch in batches:
            sigs, own, held = [], [], 0
            for _, text in _texts(batch):
                s = shingle_set(text, k)
                key = _class_of(s)
                if not len(s) or key in seen:
                    continue
                seen.add(key)
                sig = np.unique(signatures(s, light, percent, order.value))
                if len(sig):
                    sigs.append(sig)
                    own.append((key[0], len(sig)))
                    held += len(sig)
                if held > 100_000:
                    yield packed(sigs, own)
                    sigs, own, held = [], [], 0
            if sigs:
                yield packed(sigs, own)

    def packed(sigs: list[np.ndarray], own: list[tuple[int, int]]) -> pa.RecordBatch:
        return pa.RecordBatch.from_arrays([pa.array(np.concatenate(sigs).view(np.int64)), pa.array(np.repeat(np.array([d for d, _ in own], np.int64), [n for _, n in own]))], ["sig", "d1"])

    listed = stored(_lists(stored(source.mapInArrow(post, "sig bigint, d1 bigint"), "postings")), "lists")
    once = listed.groupBy("size", "x1", "x2").agg(F.min("sig").alias("sig")).select("sig")
    members = listed.select("sig", "d1", "size").join(once, "sig", "left_semi")
    classes = stored(rows.filter("n > 0").groupBy("d1", "d2").agg(F.min("doc_id").alias("rep"), F.count("*").alias("rows"), *(F.first(c).alias(c) for c in ("n", *BITS))), "classes")

    def dealt(groups: DataFrame, group: str) -> DataFrame:
        """Blocks of a large group meet two by two: a member goes to as many tasks as its group has blocks."""
        blocks = F.ceil(F.col("size") / BLOCK).cast("int")
        cut = groups.withColumn("blocks", blocks).withColumn("own", F.pmod(F.xxhash64("d1", F.lit(9)), F.col("blocks")).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), F.col("blocks") - 1)))
        task = F.xxhash64(group, F.least("own", "other"), F.greatest("own", "other"))
        return cut.select(*(c for c in groups.columns if c not in (group, "size")), task.alias("task"), (F.col("own") <= F.col("other")).alias("l"), (F.col("own") >= F.col("other")).alias("r"))

    def prune(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return edges((g, possible(g["n"], np.stack([g[b] for b in BITS], 1), g["l"], g["r"], percent, g.get("wide"))) for g in runs(batches, "task"))

    def scan(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        return edges((g, forest([np.frombuffer(b, np.uint64) for b in g["body"]], np.flatnonzero(g["l"]), np.flatnonzero(g["r"]), percent)) for g in runs(batches, "task"))

    pair = "a1 bigint, a2 bigint, b1 bigint, b2 bigint"
    # Members that sizes and parities leave a partner: components of what may be linked bound those of what is.
    attributes = classes.select("d1", "d2", "n", *BITS)
    maybe = dealt(members, "sig").join(attributes, "d1").repartition("task").sortWithinPartitions("task", "d1", "d2").mapInArrow(prune, pair)
    sized = _sized(_labelled(maybe), classes)
    large = stored(rows.filter("wide is not null").join(sized.select("d1", "d2"), ["d1", "d2"], "left_semi").select("d1", "d2", "wide").dropDuplicates(["d1", "d2"]), "large")
    if not large.isEmpty():
        again = dealt(sized, "component").join(attributes, ["d1", "d2"]).join(large, ["d1", "d2"], "left").repartition("task").sortWithinPartitions("task", "d1", "d2").mapInArrow(prune, pair)
        sized = _sized(_labelled(again), classes)

    readers = bounded(stored(classes.join(sized.select("d1", "d2"), ["d1", "d2"], "left_semi").select(F.col("rep").alias("_rep")).distinct(), "readers"))

    def unfold(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            made = [shingle_set(t, k) for _, t in _texts(batch)]
            keys = np.array([_class_of(s) for s in made], np.int64).reshape(len(made), 2)
            yield pa.RecordBatch.from_arrays([pa.array(keys[:, 0]), pa.array(keys[:, 1]), pa.array([s.tobytes() for s in made], pa.binary())], ["d1", "d2", "body"])

    bodies = source.join(readers, F.col("doc_id").eqNullSafe(F.col("_rep")), "left_semi").mapInArrow(unfold, "d1 bigint, d2 bigint, body binary").dropDuplicates(["d1", "d2"])
    linked = dealt(sized, "component").join(bodies, ["d1", "d2"]).repartition("task").sortWithinPartitions("task", "d1", "d2").mapInArrow(scan, pair)
    labels = _labelled(linked)
    found = classes.select("d1", "d2", "rep").join(labels, ["d1", "d2"])
    lowest = found.groupBy("component").agg(F.min("rep").alias("component_id"))
    solved = (
        found.join(lowest, "component").select("d1", "d2", "component_id", F.col("component.d1").alias("c1"), F.col("component.d2").alias("c2"))
        .unionByName(classes.filter("rows > 1").join(labels, ["d1", "d2"], "left_anti").select("d1", "d2", F.col("rep").alias("component_id"), F.col("d1").alias("c1"), F.col("d2").alias("c2")))
    )
    return rows, solved


def join(docs: DataFrame, k: int = 3, percent: int = 90) -> DataFrame:
    """doc_id, n_shingles, component_id for every row of docs (columns doc_id, text).

    Null and wordless texts have the empty set and link with nothing. component_id is the smallest doc_id
    reachable by links; rows that repeat an id keep their own sets, and a component whose rows all lack an id
    has none. Hashes of words, shingles and classes have 64, 64 and 128 bits; equal hashes count as equal.
    """
    rows, solved = _solve(docs.withColumn("key", F.lit(0)), k, percent)
    return rows.join(solved.drop("c1", "c2"), ["d1", "d2"], "left").select(
        "doc_id", F.col("n").alias("n_shingles"), F.when(F.col("n") > 0, F.coalesce("component_id", "doc_id")).otherwise(F.col("doc_id")).alias("component_id")
    )


def copies(docs: DataFrame, k: int, percent: int) -> DataFrame:
    """doc_id, key of the rows of docs (columns doc_id, text, key) that are not their component's first.

    key tells texts of one id apart. First is the smallest doc_id, rows without one last, then the smallest key.
    """
    rows, solved = _solve(docs, k, percent)
    members = stored(rows.join(solved, ["d1", "d2"]).select("doc_id", "key", "component_id", "c1", "c2"), "members")
    lowest = F.col("doc_id").eqNullSafe(F.col("component_id"))
    first = members.filter(lowest).groupBy("c1", "c2").agg(F.min("key").alias("first"))
    return members.join(first, ["c1", "c2"]).filter(~(lowest & (F.col("key") == F.col("first")))).select("doc_id", "key").distinct()


def op3_ngram_jaccard(spark: SparkSession, sf_dir: str) -> DataFrame:
    """join() of documents. Null and wordless texts have no shingles and link with nothing; rows that repeat an id keep their own sets."""
    return join(table(spark, sf_dir, "documents"))


ORACLE = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') AS w FROM documents),
s AS (
  SELECT DISTINCT doc_id, unnest(CASE WHEN len(w) = 0 THEN [] WHEN len(w) < 3 THEN [array_to_string(w, ' ')]
    ELSE list_transform(range(1, len(w) - 1), lambda i: w[i] || ' ' || w[i + 1] || ' ' || w[i + 2]) END) AS g FROM w),
n AS (SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id),
pairs AS (
  SELECT a.doc_id AS a, b.doc_id AS b, count(*) AS k FROM s a JOIN s b ON a.g = b.g AND a.doc_id <> b.doc_id GROUP BY a.doc_id, b.doc_id),
links AS (SELECT a, b FROM pairs JOIN n x ON x.doc_id = a JOIN n y ON y.doc_id = b WHERE 100 * k >= 90 * (x.n + y.n - k)),
reach(id, via) AS (SELECT doc_id, doc_id FROM documents UNION SELECT r.id, l.b FROM reach r JOIN links l ON l.a = r.via)
SELECT d.doc_id, coalesce(n.n, 0) AS n_shingles, c.component_id FROM documents d
LEFT JOIN n USING (doc_id) JOIN (SELECT id AS doc_id, min(via) AS component_id FROM reach GROUP BY id) c USING (doc_id)"""
