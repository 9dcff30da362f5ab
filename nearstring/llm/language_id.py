"""Language identification by bit-sliced Bloom filters over character n-grams.

Each filter row is one bit mask over all languages. The AND of the rows that an
n-gram hashes to gives every language whose n-gram set (probably) holds it, in
one look-up. A text's per-language counts of set bits, less the false positives
that the fill of each language's bit slice predicts, decide.

Defined results: null text or text with no letter gives ``und`` with score 0; a
text none of whose n-grams is known gets the most frequent language with score
0; ties go to the language with more training rows, then to the smaller name.
Repeated rows are scored alike. An empty table gives no rows. With no training
rows every text is ``und``. Columns beyond the named ones are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ._common import Shipped, discard, fraction_for, hash_share, held_out, pieces, save, table, worker_cache

UNDETERMINED = "und"
LETTER = re.compile(r"[^\W\d_]")


@dataclass(frozen=True)
class Settings:
    """``languages``: bound on the learned languages, those of most training rows.
    ``train_docs``: bound on the sampled training rows of each language.
    ``grams``: bound on the n-grams kept for each language, most frequent first.
    ``share``: an n-gram belongs to a language if its relative frequency there is
    at least this share of its highest relative frequency anywhere.
    ``rows_per_gram``: filter rows for each n-gram of the largest language, as far as
    ``most_bytes`` allow; fuller filters are corrected for, and stay right."""

    orders: tuple[int, ...] = (3, 4)
    languages: int = 1024
    train_docs: int = 3000
    grams: int = 60_000
    share: float = 0.3
    least_docs: int = 2
    hashes: int = 3
    rows_per_gram: int = 32
    most_bytes: int = 128 << 20
    chunk_chars: int = 300_000


def has_letter(text: str) -> bool:
    found = LETTER.search(text)  # also finds signs such as one half, which are no letters
    return found is not None and (found[0].isalpha() or any(map(str.isalpha, text)))


def _letters() -> np.ndarray:
    kept = worker_cache()
    if "letters" not in kept:
        kept["letters"] = np.array([chr(c).isalpha() for c in range(65536)])
    return kept["letters"]


def _grams(texts: list[str], orders: tuple[int, ...]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of all n-grams within words, word edges included, and the index of the text of each."""
    low = [t.lower() for t in texts]
    codes = np.frombuffer("\0".join([*low, ""]).encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
    letter = _letters()[np.minimum(codes, 65535)] | (codes > 65535)
    x = np.where(letter, codes, 32).astype(np.uint64)
    owner = np.repeat(np.arange(len(low)), [len(t) + 1 for t in low])
    found, owners = [], []
    for n in orders:
        m = len(x) - n + 1
        if m <= 0:
            continue
        inner = np.ones(m, dtype=bool)
        for i in range(1, n - 1):
            inner &= letter[i : i + m]
        at = np.flatnonzero(inner)
        h = np.full(len(at), n, dtype=np.uint64)
        for i in range(n):
            h = h * np.uint64(0x9E3779B97F4A7C15) + x[at + i]
            h ^= h >> np.uint64(29)
        h *= np.uint64(0xBF58476D1CE4E5B9)
        h ^= h >> np.uint64(32)
        found.append(h)
        owners.append(owner[at + 1])
    if not found:
        return np.empty(0, np.uint64), np.empty(0, np.int64)
    return np.concatenate(found), np.concatenate(owners)


def _chunks(texts: list[str | None], most: int) -> Iterator[tuple[int, int]]:
    start = size = 0
    for i, t in enumerate(texts):
        if size and size + len(t or "") > most:
            yield start, i
            start, size = i, 0
        size += len(t or "")
    if start < len(texts):
        yield start, len(texts)


def _counter(settings: Settings):
    """Rows (lang, gram, docs, uses) of each partition of the training sample."""

    def run(batches):
        for batch in pieces(batches, 1):
            langs, texts = batch.column(0).to_pylist(), batch.column(1).to_pylist()
            for lang in sorted(set(langs)):
                own = [t for t, name in zip(texts, langs) if name == lang]
                for a, b in _chunks(own, settings.chunk_chars):
                    h, doc = _grams(own[a:b], settings.orders)
                    gram, at, uses = np.unique(h, return_inverse=True, return_counts=True)
                    pairs = np.unique(at.astype(np.int64) * (b - a) + doc)
                    docs = np.bincount(pairs // (b - a), minlength=len(gram))
                    yield pa.RecordBatch.from_arrays([pa.array([lang] * len(gram), pa.string()), pa.array(gram.view(np.int64)), pa.array(docs.astype(np.int64)), pa.array(uses.astype(np.int64))], names=["lang", "gram", "docs", "uses"])

    return run


@dataclass
class Model:
    languages: list[str]  # by falling number of training rows
    slices: np.ndarray  # rows x words of 64 languages
    false_rate: np.ndarray
    settings: Settings


def _positions(h: np.ndarray, rows: int, hashes: int) -> list[np.ndarray]:
    step = (h >> np.uint64(33)) | np.uint64(1)
    return [((h + np.uint64(i) * step) & np.uint64(rows - 1)).astype(np.int64) for i in range(hashes)]


def build(languages: list[str], grams: Iterable[np.ndarray], settings: Settings, most: int | None = None) -> Model:
    """A model from the n-grams of each language in turn; ``most``: of the language that has most, if known.

    A language's bits form a Bloom filter of their own, so the rows follow the largest
    language, not all of them together, and more languages only widen the rows."""
    if most is None:
        grams = list(grams)
        most = max(map(len, grams), default=0)
    width = (len(languages) + 63) // 64 or 1
    rows = 1 << max(10, (settings.rows_per_gram * max(1, most) - 1).bit_length())
    while rows > 1024 and rows * width * 8 > settings.most_bytes:
        rows //= 2
    slices = np.zeros((rows, width), dtype=np.uint64)
    fill = np.zeros(len(languages))
    for k, g in enumerate(grams):
        bits = np.zeros(rows, dtype=bool)
        for at in _positions(g, rows, settings.hashes):
            bits[at] = True
        slices[bits, k // 64] |= np.uint64(1) << np.uint64(k % 64)
        fill[k] = bits.mean()
    return Model(languages, slices, fill**settings.hashes, settings)


def fit(docs: DataFrame, settings: Settings = Settings()) -> Model:
    """Learn from the non-held-out rows (text, lang) of ``docs``, at most ``train_docs`` a language.

    The sample is a fixed pseudo-random choice by doc_id; every n-gram of it is
    counted on the executors and only each language's leading ones reach the driver.
    """
    rows = docs.where(F.col("lang").isNotNull() & F.col("text").isNotNull() & ~held_out(F.col("doc_id")))
    sizes = {r["lang"]: r["n"] for r in rows.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "lang").limit(settings.languages).collect()}
    if not sizes:
        return build([], [], settings)
    languages = sorted(sizes, key=lambda name: (-sizes[name], name))
    share = F.create_map(*[F.lit(x) for name in languages for x in (name, fraction_for(sizes[name], settings.train_docs))])
    sample = rows.where(hash_share(F.col("doc_id"), 11) < share[F.col("lang")]).select("lang", "text")
    counts = sample.mapInArrow(_counter(settings), "lang string, gram long, docs long, uses long")
    counts = counts.groupBy("lang", "gram").agg(F.sum("docs").alias("docs"), F.sum("uses").alias("uses"))
    counts = save(counts, "gram-counts")  # read three times below
    sums = counts.groupBy("lang").agg(F.sum("uses").alias("all_uses"))
    rates = counts.join(F.broadcast(sums), "lang").withColumn("rate", F.col("uses") / F.col("all_uses"))
    best = rates.groupBy("gram").agg(F.max("rate").alias("best"))
    chosen = rates.where(F.col("docs") >= F.least(F.lit(settings.least_docs), F.lit(min(sizes.values())))).join(best, "gram").where(F.col("rate") >= settings.share * F.col("best"))
    leading = F.row_number().over(Window.partitionBy("lang").orderBy(F.desc("uses"), "gram"))
    chosen = save(chosen.withColumn("rank", leading).where(F.col("rank") <= settings.grams).select("lang", "gram"), "grams")
    discard(counts)
    most = chosen.groupBy("lang").count().agg(F.max("count")).first()[0] or 0
    model = build(languages, _lists(chosen, languages), settings, most)
    discard(chosen)
    return model


def _lists(chosen: DataFrame, languages: list[str], at_once: int = 32) -> Iterator[np.ndarray]:
    """The n-grams of each language, a few languages at a time."""
    for a in range(0, len(languages), at_once):
        part = chosen.where(F.col("lang").isin(languages[a : a + at_once])).toPandas()
        by = dict(iter(part.groupby("lang")["gram"]))
        for name in languages[a : a + at_once]:
            yield by[name].to_numpy(np.int64).view(np.uint64) if name in by else np.empty(0, np.uint64)


def classify(model: Model, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
    n, width = len(texts), len(model.languages)
    names, scores = [UNDETERMINED] * n, np.zeros(n)
    for a, b in _chunks(texts, model.settings.chunk_chars):
        own = [t or "" for t in texts[a:b]]
        if not width:
            continue
        h, doc = _grams(own, model.settings.orders)
        hit = np.full((len(h), model.slices.shape[1]), ~np.uint64(0))
        for at in _positions(h, len(model.slices), model.settings.hashes):
            hit &= model.slices[at]
        total = np.bincount(doc, minlength=b - a)
        counts = np.empty((b - a, width))
        for k in range(width):
            bit = (hit[:, k // 64] >> np.uint64(k % 64)) & np.uint64(1)
            counts[:, k] = np.bincount(doc[bit.view(np.int64) != 0], minlength=b - a)
        true = np.clip((counts - total[:, None] * model.false_rate) / np.maximum(1 - model.false_rate, 1e-9), 0, None)
        best, every = true.argmax(axis=1), true.sum(axis=1)
        for i, t in enumerate(own):
            if has_letter(t):
                names[a + i] = model.languages[best[i]]
                scores[a + i] = true[i, best[i]] / every[i] if every[i] > 0 else 0.0
    return names, scores


def predict(docs: DataFrame, model: Model) -> DataFrame:
    """doc_id, held_out, lang_pred, score of each row, from its whole text alone."""
    kept = Shipped(docs.sparkSession, model)

    def run(batches):
        for batch in pieces(batches, 2):
            names, scores = classify(kept.get(), batch.column(2).to_pylist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(names, pa.string()), pa.array(scores, pa.float64())], names=["doc_id", "held_out", "lang_pred", "score"])

    rows = docs.select("doc_id", held_out(F.col("doc_id")).alias("held_out"), "text")
    return rows.mapInArrow(run, "doc_id long, held_out boolean, lang_pred string, score double")


def op1_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return predict(docs, fit(docs))
