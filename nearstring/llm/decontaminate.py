"""Benchmark decontamination by winnowed word fingerprints, on SQL functions alone.

Both sides hash every run of GRAM words and keep the least hash of each window of
WINDOW neighbouring runs. Two texts that share any SPAN words in a row share the
window of hashes over them and hence its least hash, so joining the kept hashes
finds every document with a shared span. Documents found are then matched word
by word: all their windows meet the items' windows as text, which extends each
hit over exactly the words it covers. Items of fewer than SPAN words are one
window, joined by the hash of all their words.

Defined results: null and empty texts have no words and no hits, items without
words never match. Each input row gives one output row with the hits of its own
text, also where rows repeat a doc_id; a null doc_id is an id like any other,
a null item_id counts for no item. Empty tables: no documents, no rows; no
items, no hits. Extra columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ._common import ascii_lower, save, table

SPAN, GRAM = 10, 5
WINDOW = SPAN - GRAM + 1
#: What may stand between words, after lower-casing A-Z. A fixed value.
NO_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Rows of one long each up to which a side is broadcast (about 32 MB); beyond it is shuffled.
BROADCAST_ROWS = 1_000_000
#: Bytes of windows as text up to which these are.
BROADCAST_BYTES = 16 << 20


def words(text: Column) -> Column:
    return F.array_remove(F.split(ascii_lower(F.coalesce(text, F.lit(""))), NO_WORD), "")


def _text_key() -> Column:
    return F.xxhash64("text")


def _runs(length: int, make) -> Column:
    """An array of make(position from 0) for each run of so many words."""
    n = F.size("words") - F.lit(length)
    return F.when(n >= 0, F.transform(F.sequence(F.lit(0), n), make)).otherwise(F.expr("array()"))


def _hash_at(length: int):
    return lambda i: F.xxhash64(*[F.get(F.col("words"), i + F.lit(j)) for j in range(length)])


def _fingerprints(rows: DataFrame, key: str, lengths: list[int]) -> DataFrame:
    """(key, fp) of rows with ``words``: winnowed hashes, and hashes of all runs of each of the short lengths."""
    rows = rows.select(key, "words", _runs(GRAM, _hash_at(GRAM)).alias("runs"))
    n = F.size("runs") - F.lit(WINDOW)
    least = F.transform(F.sequence(F.lit(0), n), lambda i: F.least(*[F.get(F.col("runs"), i + F.lit(j)) for j in range(WINDOW)]))
    kept = F.array_distinct(F.when(n >= 0, least).otherwise(F.expr("cast(array() as array<bigint>)")))
    found = rows.select(key, F.explode(kept).alias("fp"))
    for length in lengths:
        hashes = F.array_distinct(_runs(length, _hash_at(length)).cast("array<bigint>"))
        found = found.unionByName(rows.select(key, F.explode(hashes).alias("fp")))
    return found


def _windows(rows: DataFrame, length: int) -> DataFrame:
    """Every run of so many words as text, with its position."""
    text = _runs(length, lambda i: F.array_join(F.slice(F.col("words"), i + F.lit(1), length), " ")).cast("array<string>")
    kept = [c for c in rows.columns if c != "words"]
    return rows.select(*kept, F.lit(length).alias("length"), F.posexplode(text).alias("pos", "window"))


def hits(docs: DataFrame, items: DataFrame) -> DataFrame:
    """(doc_id, text_key, pos, length, item_id): each place of a text where a window of an item begins; text_key tells texts of one doc_id apart."""
    items = items.select("item_id", words(F.col("text")).alias("words")).where(F.size("words") > 0)
    size = F.least(F.size("words"), F.lit(SPAN))
    lengths = sorted(r[0] for r in items.select(size.alias("n")).where(F.col("n") < SPAN).distinct().collect())  # at most nine
    short = [items.where(F.size("words") == n) for n in lengths]
    own = _windows(items.where(F.size("words") >= SPAN), SPAN)
    for n, part in zip(lengths, short):
        own = own.unionByName(_windows(part, n))
    marks = _fingerprints(items.where(F.size("words") >= SPAN), "item_id", []).select("fp")
    for n, part in zip(lengths, short):
        marks = marks.unionByName(part.select(F.xxhash64(*[F.col("words")[j] for j in range(n)]).alias("fp")))
    own, marks = save(own.select("window", "length", "item_id").distinct(), "item-windows"), save(marks.distinct(), "item-marks")
    spread = docs.select("doc_id", words(F.col("text")).alias("words"))
    marks = F.broadcast(marks) if marks.count() <= BROADCAST_ROWS else marks
    touched = _fingerprints(spread, "doc_id", lengths).join(marks, "fp", "left_semi").select(F.col("doc_id").alias("hit_id")).distinct()
    touched = save(touched, "touched")
    near = F.broadcast(touched) if touched.count() <= BROADCAST_ROWS else touched
    again = docs.select("doc_id", "text").join(near, F.col("doc_id").eqNullSafe(F.col("hit_id")), "left_semi")
    again = again.select("doc_id", _text_key().alias("text_key"), words(F.col("text")).alias("words"))
    places = _windows(again, SPAN)
    for n in lengths:
        places = places.unionByName(_windows(again, n))
    size = own.agg(F.coalesce(F.sum(F.octet_length("window") + 24), F.lit(0))).first()[0]
    return places.join(F.broadcast(own) if size <= BROADCAST_BYTES else own, ["window", "length"]).select("doc_id", "text_key", "pos", "length", "item_id")


def covered(spans: Column) -> Column:
    """How many words an array of (pos, length) covers, overlaps once."""
    start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))

    def step(acc, s):
        end = s["pos"] + s["length"]
        return F.struct(F.greatest(acc["end"], end).alias("end"), (acc["n"] + F.greatest(F.lit(0), end - F.greatest(s["pos"], acc["end"]))).alias("n"))

    return F.aggregate(F.array_sort(spans), start, step, lambda acc: acc["n"])


def decontaminate(docs: DataFrame, items: DataFrame) -> DataFrame:
    """One row of counts and the digest of the items found for each row of docs."""
    spans = hits(docs, items).groupBy(F.col("doc_id").alias("hit_id"), F.col("text_key").alias("hit_key")).agg(covered(F.collect_set(F.struct("pos", "length"))).alias("n_hit"), F.array_sort(F.collect_set(F.col("item_id").cast("string"))).alias("items"))
    every = docs.select("doc_id", _text_key().alias("text_key"), F.size(words(F.col("text"))).cast("long").alias("n_words"))
    joined = every.join(spans, F.col("doc_id").eqNullSafe(F.col("hit_id")) & (F.col("text_key") == F.col("hit_key")), "left")
    items_found = F.coalesce("items", F.expr("cast(array() as array<string>)"))
    n_hit = F.coalesce("n_hit", F.lit(0)).cast("long")
    return joined.select("doc_id", "n_words", n_hit.alias("n_hit"), F.size(items_found).cast("long").alias("n_items"), F.sha2(F.concat_ws(",", items_found), 256).alias("items_sha256"), (n_hit > 0).alias("contaminated"))


def op3_decontaminate(spark: SparkSession, sf_dir: str) -> DataFrame:
    return decontaminate(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


ORACLE = r"""
WITH d AS (
  SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM documents
), b AS (
  SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w
  FROM benchmark
), bl AS (
  SELECT item_id, w, least(len(w), 10) AS n FROM b WHERE len(w) > 0
), bw AS (
  SELECT DISTINCT item_id, n, array_to_string(w[p:p + n - 1], ' ') AS win
  FROM (SELECT item_id, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM bl)
), dw AS (
  SELECT doc_id, p, n, array_to_string(w[p:p + n - 1], ' ') AS win
  FROM (SELECT doc_id, w, n, unnest(range(1, len(w) - n + 2)) AS p FROM d, (SELECT DISTINCT n FROM bl))
), h AS (
  SELECT doc_id, p, n, item_id FROM dw JOIN bw USING (n, win)
), c AS (
  SELECT doc_id, count(DISTINCT p + k) AS n_hit FROM (SELECT doc_id, p, unnest(range(0, n)) AS k FROM h) GROUP BY doc_id
), i AS (
  SELECT doc_id, count(DISTINCT item_id) AS n_items, list_sort(list(DISTINCT CAST(item_id AS VARCHAR))) AS items FROM h GROUP BY doc_id
)
SELECT d.doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
  sha256(coalesce(array_to_string(items, ','), '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM d LEFT JOIN c USING (doc_id) LEFT JOIN i USING (doc_id)
"""
