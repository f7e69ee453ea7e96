"""Benchmark decontamination by greedy string tiling.

A document is held against a benchmark item only if they share seeds (runs of words). Tiles are then laid
greedily, longest first, found by running Karp-Rabin with a shrinking window; the share of the item's words
under tiles decides. Because tiles may stand in any order, reordered passages are caught.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark import Broadcast
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import table
from .textops import pieces, window_hashes, word_hashes

WORD = re.compile(rb"[0-9A-Za-z_\x80-\xff]+")
PIECE = 2_000_000
_BASE = 0x9E3779B97F4A7C15


def words_of(text: str | None) -> list[bytes]:
    return WORD.findall((text or "").lower().encode("utf-8", "replace"))


def _prefix(words: np.ndarray) -> list[int]:
    """Karp-Rabin prefix values, modulo 2^64."""
    out, h = [0], 0
    for w in words.tolist():
        h = (h * _BASE + w) & 0xFFFFFFFFFFFFFFFF
        out.append(h)
    return out


def _windows(prefix: np.ndarray, size: int) -> np.ndarray:
    return prefix[size:] - prefix[:-size] * np.uint64(pow(_BASE, size, 1 << 64))


def greedy_tiles(doc: np.ndarray, item: np.ndarray, shortest: int) -> list[tuple[int, int, int]]:
    """Non-overlapping common runs (start in item, start in doc, length), longest first, none below ``shortest``."""
    tiles: list[tuple[int, int, int]] = []
    size = min(len(item), len(doc))
    if size < shortest:
        return tiles
    free_doc, free_item = np.ones(len(doc), bool), np.ones(len(item), bool)
    h_doc, h_item = (np.array(_prefix(x), np.uint64) for x in (doc, item))
    while True:
        hashes = _windows(h_item, size)
        taken_item, taken_doc = (np.concatenate([[0], np.cumsum(~f)]) for f in (free_item, free_doc))
        places: dict[int, list[int]] = {}
        for i in np.flatnonzero(taken_item[size:] == taken_item[:-size]):
            places.setdefault(int(hashes[i]), []).append(int(i))
        found, longest = [], 0
        if places:
            seen = _windows(h_doc, size)
            open_doc = (taken_doc[size:] == taken_doc[:-size]) & np.isin(seen, np.fromiter(places, np.uint64, len(places)))
            for j in np.flatnonzero(open_doc):
                for i in places[int(seen[j])]:
                    if i and j and free_item[i - 1] and free_doc[j - 1] and item[i - 1] == doc[j - 1]:
                        continue  # the run that starts further left holds it
                    if not np.array_equal(item[i : i + size], doc[j : j + size]):
                        continue
                    n = size
                    while i + n < len(item) and j + n < len(doc) and free_item[i + n] and free_doc[j + n] and item[i + n] == doc[j + n]:
                        n += 1
                    found.append((-n, i, int(j)))
                    longest = max(longest, n)
        if longest > 2 * size:
            size = longest
            continue
        found.sort()
        again = False
        for n, i, j in found:
            n = -n
            if free_item[i : i + n].all() and free_doc[j : j + n].all():
                free_item[i : i + n] = free_doc[j : j + n] = False
                tiles.append((i, j, n))
            else:
                again = True  # part of it may still be free, and as long as the window
        if not again:
            if size <= shortest:
                return tiles
            size = max(shortest, size // 2)


class Items:
    """One block of benchmark items: their words, and a sorted index of their seeds."""

    def __init__(self, rows: list[tuple[int | None, str | None]], seed: int):
        words = [(k, word_hashes(words_of(t))) for k, t in rows]
        self.items = [(k, w) for k, w in words if len(w) >= seed]
        runs = [window_hashes(w, seed) for _, w in self.items]
        self.hashes = np.concatenate(runs) if runs else np.zeros(0, np.uint64)
        self.owner = np.repeat(np.arange(len(runs)), [len(r) for r in runs]).astype(np.int64)
        self.at = np.concatenate([np.arange(len(r)) for r in runs]) if runs else np.zeros(0, np.int64)
        order = np.argsort(self.hashes, kind="stable")
        self.hashes, self.owner, self.at = self.hashes[order], self.owner[order], self.at[order]
        self.distinct = np.unique(self.hashes)


def matches(doc: np.ndarray, block: Items, seed: int, coverage: float) -> Iterator[tuple[int | None, int, int, float, list]]:
    """Items of which at least the share ``coverage`` is tiled: (item, tiled words, tiles, share, tiles)."""
    own = window_hashes(doc, seed)
    if not len(own) or not len(block.distinct):
        return
    slot = np.minimum(np.searchsorted(block.distinct, own), len(block.distinct) - 1)
    hit = np.unique(own[block.distinct[slot] == own])
    if not len(hit):
        return
    shared = np.isin(block.hashes, hit)
    for k in np.unique(block.owner[shared]):
        key, item = block.items[k]
        under = np.zeros(len(item), bool)  # what seeds cover bounds what tiles can cover
        for i in block.at[shared & (block.owner == k)]:
            under[i : i + seed] = True
        if under.sum() < coverage * len(item):
            continue
        tiles = greedy_tiles(doc, item, seed)
        covered = sum(n for _, _, n in tiles)
        if covered >= coverage * len(item):
            yield key, covered, len(tiles), covered / len(item), tiles


def _blocks(spark: SparkSession, benchmark: DataFrame, block_words: int) -> Iterator[Broadcast]:
    """The benchmark's items as broadcasts of about ``block_words`` words each."""
    items = benchmark.select("item_id", "text").filter("text is not null")
    letters = items.agg(F.sum(F.length("text"))).first()[0] or 0
    blocks = max(1, -(-int(letters) // (4 * block_words)))
    for k in range(blocks):
        own = items if blocks == 1 else items.filter(F.pmod(F.xxhash64("item_id", "text"), F.lit(blocks)) == k)
        yield spark.sparkContext.broadcast([(r["item_id"], r["text"]) for r in own.collect()])


def contaminated(docs: DataFrame, benchmark: DataFrame, seed: int = 5, coverage: float = 0.6, block_words: int = 2_000_000) -> DataFrame:
    """doc_id, item_id, covered_words, n_tiles, coverage: pairs where tiles of at least ``seed`` words cover the item.

    The benchmark is broadcast in blocks of about ``block_words`` words, one pass for each, so what is sent
    has a bound whatever the benchmark's size. Null and empty texts match nothing, nor do items of fewer
    words than a seed. Repeated rows of either table give repeated pairs.
    """
    parts = []
    for block in _blocks(docs.sparkSession, benchmark, block_words):

        def run(batches: Iterator[pa.RecordBatch], block=block) -> Iterator[pa.RecordBatch]:
            index = Items(block.value, seed)
            for batch in batches:
                keys, out = batch.column("doc_id"), []
                for at, texts in pieces(batch.column("text"), PIECE):
                    for i, text in enumerate(texts):
                        found = words_of(text)
                        if len(found) >= seed:
                            key = keys[at + i].as_py()
                            out += [(key, *m[:4]) for m in matches(word_hashes(found), index, seed, coverage)]
                columns = list(zip(*out)) if out else [[]] * 5
                kinds = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.float64()]
                yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(columns, kinds)], ["doc_id", "item_id", "covered_words", "n_tiles", "coverage"])

        parts.append(docs.select(F.col("doc_id").cast("bigint"), "text").mapInArrow(run, "doc_id bigint, item_id bigint, covered_words bigint, n_tiles bigint, coverage double"))
    out = parts[0]
    for p in parts[1:]:
        out = out.unionByName(p)
    return out


def without_leaks(docs: DataFrame, benchmark: DataFrame, seed: int = 5, coverage: float = 0.6, block_words: int = 2_000_000) -> DataFrame:
    """The rows of docs whose text holds no item, with all their columns: decided in place, nothing is joined back."""
    for flag in _blocks(docs.sparkSession, benchmark, block_words):

        def run(batches: Iterator[pa.RecordBatch], block=flag) -> Iterator[pa.RecordBatch]:
            index = Items(block.value, seed)
            for batch in batches:
                clean = []
                for _, texts in pieces(batch.column("text"), PIECE):
                    for text in texts:
                        found = words_of(text)
                        clean.append(len(found) < seed or next(matches(word_hashes(found), index, seed, coverage), None) is None)
                yield batch.filter(pa.array(clean, pa.bool_()))

        docs = docs.mapInArrow(run, T.StructType(docs.schema.fields))
    return docs


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    """contaminated() of documents and benchmark. Null and short texts match nothing; an empty benchmark gives no row; repeated rows give repeated pairs."""
    return contaminated(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))
