"""Language identification: multinomial naive Bayes over hashed character n-grams."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import fold, table
from .textops import mix, pieces

#: Characters a numpy step works on at once; bounds a worker's memory.
PIECE = 400_000
UNKNOWN = "und"


def _letters() -> np.ndarray:
    if not hasattr(_letters, "table"):
        # 0: space and every other sign that is no letter; letters stand for themselves.
        _letters.table = np.fromiter((str.isalpha(chr(i)) for i in range(0x110000)), bool, 0x110000)
    return _letters.table


def ngram_buckets(texts: list[str], buckets: int, orders: tuple[int, ...]) -> Iterator[tuple[np.ndarray, np.ndarray, np.ndarray]]:
    """For each order: bucket of every n-gram, and first n-gram of each text; last, whether each text has letters.

    Texts are lower-cased, and runs of other signs than letters count as one space.
    """
    low = [t.lower() for t in texts]
    sizes = np.fromiter((len(t) + 2 for t in low), np.int64, len(low))
    code = np.frombuffer("".join(f" {t} " for t in low).encode("utf-32-le", "surrogatepass"), np.uint32)
    letter = _letters()[code]
    code = np.where(letter, code, np.uint32(32))
    doc = np.repeat(np.arange(len(low)), sizes)
    keep = letter.copy()
    keep[1:] |= letter[:-1]  # the first of a run of spaces stays
    first_of_doc = np.zeros(len(code), bool)
    first_of_doc[np.cumsum(sizes) - sizes] = True
    keep |= first_of_doc
    has = np.zeros(len(low), bool)
    has[doc[letter]] = True
    code, doc = code[keep].astype(np.uint64), doc[keep]
    for n in orders:
        m = max(len(code) - n + 1, 0)
        h = np.full(m, n, np.uint64)
        for i in range(n):
            h = h * np.uint64(0x100000001B3) + code[i : i + m]
        inside = doc[:m] == doc[n - 1 : n - 1 + m]
        yield (mix(h[inside]) % np.uint64(buckets)).astype(np.int64), doc[:m][inside], has


def train(docs: DataFrame, buckets: int = 1 << 15, orders: tuple[int, ...] = (1, 2, 3), max_docs_per_lang: int = 3000, smooth: float = 0.5) -> dict:
    """Fit on rows with text and lang, a hash sample of about ``max_docs_per_lang`` rows of each language.

    Returns languages, and log-probabilities as a float32 matrix (buckets x languages); its size depends on
    the number of languages and buckets only. Counting runs on the executors.
    """
    spark = docs.sparkSession
    rows = docs.filter("text is not null and lang is not null").select("doc_id", "text", "lang")
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count("*").alias("n")).collect()}
    if not sizes:
        return {"langs": [], "weights": np.zeros((buckets, 0), np.float32), "prior": np.zeros(0), "orders": orders}
    langs = sorted(sizes)
    share = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(min(1.0, max_docs_per_lang / sizes[k])))])
    rank = F.pmod(F.xxhash64("doc_id", F.lit(17)), F.lit(1_000_000)) / 1e6
    sample = rows.filter(rank < share[F.col("lang")]).select("text", "lang")

    def count(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        totals: dict[str, np.ndarray] = {}
        for batch in batches:
            names = np.array(batch.column("lang").to_pylist(), object)
            for at, texts in pieces(batch.column("text"), PIECE):
                for b, doc, _ in ngram_buckets(texts, buckets, orders):
                    own = names[at : at + len(texts)][doc]
                    for k in set(own):
                        add = np.bincount(b[own == k], minlength=buckets)
                        totals[k] = totals[k] + add if k in totals else add
        for k, n in totals.items():
            at = np.flatnonzero(n)
            yield pa.RecordBatch.from_pydict({"lang": pa.array([k] * len(at), pa.string()), "bucket": at.astype(np.int32), "n": n[at].astype(np.int64)})

    counted = sample.mapInArrow(count, "lang string, bucket int, n bigint").groupBy("lang", "bucket").agg(F.sum("n").alias("n")).toArrow()
    freq = np.full((buckets, len(langs)), smooth)
    place = {k: i for i, k in enumerate(langs)}
    column = np.fromiter((place[k] for k in counted["lang"].to_pylist()), np.int64, counted.num_rows)
    freq[counted["bucket"].to_numpy(), column] += counted["n"].to_numpy()
    del spark
    prior = np.log(np.array([sizes[k] for k in langs], float) / sum(sizes.values()))
    return {"langs": langs, "weights": np.log(freq / freq.sum(0)).astype(np.float32), "prior": prior, "orders": orders}


def predict(docs: DataFrame, model: dict, pred: str = "lang_pred", score: str = "score") -> DataFrame:
    """Adds ``pred`` and ``score`` (posterior of the prediction) to rows with ``text``; columns of these names are replaced.

    Null texts, texts without a letter, and all texts where nothing could be learned get ``und`` and score 0.
    """
    spark = docs.sparkSession
    langs, prior, orders = model["langs"], model["prior"], model["orders"]
    weights = spark.sparkContext.broadcast(model["weights"])
    fields = [f for f in docs.schema.fields if f.name not in (pred, score)]
    buckets = model["weights"].shape[0]

    def label(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        matrix = weights.value
        for batch in batches:
            found, best = [], []
            for _, texts in pieces(batch.column("text"), PIECE):
                total = np.tile(prior, (len(texts), 1)) if langs else np.zeros((len(texts), 1))
                has = np.zeros(len(texts), bool)
                if langs:
                    for b, doc, has in ngram_buckets([t or "" for t in texts], buckets, orders):  # noqa: B007
                        if len(b):
                            first = np.flatnonzero(np.r_[True, doc[1:] != doc[:-1]])
                            total[doc[first]] += np.add.reduceat(matrix[b], first, axis=0, dtype=np.float64)
                top = total.argmax(1)
                post = 1.0 / np.exp(np.minimum(total - total.max(1, keepdims=True), 0)).sum(1)
                found += [langs[t] if h else UNKNOWN for t, h in zip(top, has)]
                best += [float(p) if h else 0.0 for p, h in zip(post, has)]
            columns = [batch.column(f.name) for f in fields]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(found, pa.string()), pa.array(best, pa.float64())], [*(f.name for f in fields), pred, score])

    schema = T.StructType([*fields, T.StructField(pred, T.StringType()), T.StructField(score, T.DoubleType())])
    return docs.select(*[F.col(f"`{f.name}`") for f in fields]).mapInArrow(label, schema)


def identify(docs: DataFrame, **params) -> DataFrame:
    """doc_id, held_out, lang_pred, score. Learns from rows outside the held-out fold only."""
    model = train(docs.filter(fold("doc_id") != 1), **params)
    rows = docs.select("doc_id", "text", (fold("doc_id") == 1).alias("held_out"))
    return predict(rows, model).select("doc_id", "held_out", "lang_pred", "score")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    """identify() of documents. Null and letterless texts are ``und`` with score 0, as are all where nothing could be learned."""
    return identify(table(spark, sf_dir, "documents"))
