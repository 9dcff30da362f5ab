"""The approximate join as SQL text, and SQL functions for hand-written queries."""

from __future__ import annotations

from pyspark.sql import SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from nearstring.functions import bounds
from nearstring.functions.predicates import block_distance, substring_distance_bits


def register(spark: SparkSession) -> None:
    """Make within_edits, within_edits_substring, within_block_moves and the table function gram_rows known to the session.

    The first and the last are SQL bodies, which the optimizer sees through.
    """
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION within_edits(a STRING, b STRING, k INT) RETURNS BOOLEAN RETURN levenshtein(a, b, k) >= 0")
    spark.sql(
        """CREATE OR REPLACE TEMPORARY FUNCTION gram_rows(s STRING, q INT) RETURNS TABLE(pos INT, gram STRING)
        RETURN SELECT p, substring(concat(repeat(chr(1), q - 1), s, repeat(chr(2), q - 1)), p, q)
        FROM (SELECT explode(CASE WHEN char_length(s) + q > 1 THEN sequence(1, char_length(s) + q - 1) ELSE cast(array() AS ARRAY<INT>) END) AS p)"""
    )

    def part(p, t, k):
        return None if p is None or t is None or k is None else substring_distance_bits(p, t) <= k

    def moves(a, b, beta, k):
        return None if None in (a, b, beta, k) else block_distance(a, b, beta, k) is not None

    spark.udf.register("within_edits_substring", F.udf(part, T.BooleanType(), useArrow=True))
    spark.udf.register("within_block_moves", F.udf(moves, T.BooleanType(), useArrow=True))


def approx_join_sql(left: str, right: str, lkey: str, lcol: str, rkey: str, rcol: str, k: int, q: int = 2) -> str:
    """Spark SQL of the filtered join of two tables or views: grams, filters, completion, test.

    Equal strings are joined once, each under the smallest key of its string, and rows return at the end.
    Names go in as they are: they must come from the program, not from its users.
    """
    cutoff = bounds.short_cutoff(q, k)

    def rows(table, key, col):
        return f"SELECT {key} AS id, {col} AS s FROM {table} WHERE {key} IS NOT NULL AND {col} IS NOT NULL"

    def strings(name):
        return f"SELECT min(id) AS id, s, char_length(s) AS n FROM {name} GROUP BY s"

    def grams(name):
        padded = f"concat(repeat(chr(1), {q - 1}), s, repeat(chr(2), {q - 1}))"
        return f"SELECT id, n, p AS pos, substring({padded}, p, {q}) AS gram FROM {name} LATERAL VIEW explode(CASE WHEN n + {q} > 1 THEN sequence(1, n + {q - 1}) ELSE cast(array() AS ARRAY<INT>) END) x AS p"

    return f"""
WITH left_rows AS ({rows(left, lkey, lcol)}),
right_rows AS ({rows(right, rkey, rcol)}),
a AS ({strings("left_rows")}),
b AS ({strings("right_rows")}),
ga AS ({grams("a")}),
gb AS ({grams("b")}),
common AS (
  SELECT ga.id AS id1, gb.id AS id2, count(*) AS shared, max(greatest(ga.n, gb.n)) AS longer
  FROM ga JOIN gb ON ga.gram = gb.gram AND abs(ga.pos - gb.pos) <= {k} AND abs(ga.n - gb.n) <= {k}
  WHERE greatest(ga.n, gb.n) > {cutoff}
  GROUP BY ga.id, gb.id
),
pairs AS (
  SELECT id1, id2 FROM common WHERE shared >= longer + {q - 1 - k * q}
  UNION ALL
  SELECT x.id, b.id FROM (SELECT id, n, explode(sequence(n - {k}, n + {k})) AS m FROM a WHERE n <= {cutoff}) x
  JOIN b ON b.n = x.m WHERE b.n <= {cutoff}
),
found AS (
  SELECT a.s AS s1, b.s AS s2, levenshtein(a.s, b.s, {k}) AS dist
  FROM pairs JOIN a ON a.id = id1 JOIN b ON b.id = id2
  WHERE levenshtein(a.s, b.s, {k}) >= 0
)
SELECT l.id AS id1, r.id AS id2, s1, s2, dist
FROM found JOIN left_rows l ON l.s = s1 JOIN right_rows r ON r.s = s2
"""
