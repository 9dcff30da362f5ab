"""Workload fixtures on the given tables, each as one SQL text for both engines.

``{norm}`` and ``{words}`` stand for the few expressions whose spelling differs
between Spark and DuckDB. Fixtures named in ``ANY_TEXT`` can hold characters beyond
ASCII, and DuckDB's distance counts bytes: SQL with a distance on them is right on
ASCII tables alone.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

#: Spellings of the two engines: white space made one blank, the first n words, the title of a page.
SPARK = {
    "norm": r"trim(regexp_replace({0}, '\\s+', ' '))",
    "words": "array_join(slice(split({0}, ' '), 1, {1}), ' ')",
    "title": "regexp_extract(html, '<title>(.*?)</title>', 1)",
}
DUCKDB = {
    "norm": r"trim(regexp_replace({0}, '\s+', ' ', 'g'))",
    "words": "array_to_string(string_split({0}, ' ')[1:{1}], ' ')",
    "title": "regexp_extract(html, '<title>(.*?)</title>', 1)",
}

#: One injected error by id: none, a character dropped, replaced, inserted, or two exchanged.
ERROR = """CASE id % 5 WHEN 0 THEN s
  WHEN 1 THEN concat(substring(s, 1, p - 1), substring(s, p + 1))
  WHEN 2 THEN concat(substring(s, 1, p - 1), 'z', substring(s, p + 1))
  WHEN 3 THEN concat(substring(s, 1, p - 1), 'q', substring(s, p))
  ELSE concat(substring(s, 1, p - 1), substring(s, p + 1, 1), substring(s, p, 1), substring(s, p + 2)) END"""


def _with_error(inner: str) -> str:
    return f"SELECT id, id % 5 AS v, {ERROR} AS s FROM (SELECT id, s, CAST(1 + (7 * id) % length(s) AS INT) AS p FROM ({inner}))"


def fixtures(dialect: dict[str, str]) -> dict[str, str]:
    """SQL of each fixture; columns id and s, and v where an error was injected."""

    def norm(x):
        return dialect["norm"].format(x)

    def words(x, n):
        return dialect["words"].format(x, n)

    text = norm("text")
    name = "min(p_partkey) AS id, p_name AS s FROM part GROUP BY p_name"
    customer = "SELECT CAST(c_custkey AS BIGINT) AS id, concat(c_name, ' ', c_mktsegment) AS s FROM customer"
    nations = "nation n JOIN region r ON n.n_regionkey = r.r_regionkey"
    address = f"SELECT CAST(c_custkey AS BIGINT) AS id, concat(CAST(c_custkey % 1000 AS STRING), ' Main ', n_name, ' ', r_name, ' ', c_mktsegment) AS s FROM {nations} JOIN customer c ON c.c_nationkey = n.n_nationkey"
    first, second = "split_part(p_name, ' ', 1)", "split_part(p_name, ' ', 2)"
    made = {
        "short_names": f"SELECT CAST(doc_id AS BIGINT) AS id, {words(text, 2)} AS s FROM documents",
        "mid_concat": f"SELECT CAST(doc_id AS BIGINT) AS id, concat(lang, ' ', source, ' ', {words(text, 5)}) AS s FROM documents",
        "wide_uniform": f"SELECT CAST(doc_id AS BIGINT) AS id, concat(lang, ' ', substring({text}, 1, CAST(n_chars % 64 AS INT))) AS s FROM documents",
        "cust3": "SELECT CAST(c_custkey AS BIGINT) AS id, concat(c_name, ' ', c_mktsegment, ' ', n_name) AS s FROM customer JOIN nation ON c_nationkey = n_nationkey",
        "page_titles": f"SELECT CAST(page_id AS BIGINT) AS id, {dialect['title']} AS s FROM pages",
        "page_urls": "SELECT CAST(page_id AS BIGINT) AS id, url AS s FROM pages",
        "part_types": "SELECT CAST(p_partkey AS BIGINT) AS id, concat(p_name, ' ', p_type) AS s FROM part",
        "part_names": f"SELECT CAST(id AS BIGINT) AS id, s FROM (SELECT {name})",
        "typo_parts": _with_error("SELECT CAST(p_partkey AS BIGINT) AS id, p_name AS s FROM part"),
        "customers": customer,
        "typo_customers": _with_error(customer),
        "geo_patterns": f"SELECT CAST(n_nationkey AS BIGINT) AS id, concat(n_name, ' ', r_name) AS s FROM {nations}",
        "geo_addresses": _with_error(address),
        "passages": "SELECT CAST(item_id AS BIGINT) AS id, text AS s FROM benchmark",
        "texts": "SELECT CAST(doc_id AS BIGINT) AS id, text AS s FROM documents",
        "names_spaced": f"SELECT CAST(id AS BIGINT) AS id, concat(s, ' ') AS s FROM (SELECT {name})",
        "names_swapped": f"SELECT CAST(id AS BIGINT) AS id, concat({second}, ' ', {first}, ' ') AS s FROM (SELECT min(p_partkey) AS id, p_name FROM part GROUP BY p_name)",
    }
    made["probe_set"] = f"SELECT id, s FROM ({made['short_names']}) WHERE id % 100 = 0"
    return made


#: Fixtures whose strings may hold any character.
ANY_TEXT = ("short_names", "mid_concat", "wide_uniform", "page_titles", "probe_set")
TABLES = ("region", "nation", "customer", "supplier", "part", "documents", "pages", "benchmark", "conversations", "events")


def fixture(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    """A fixture as DataFrame; the tables it names are bound to the files of sf_dir, no view is made."""
    sql = fixtures(SPARK)[name]
    for t in TABLES:
        sql = _bind(sql, t, f"parquet.`{sf_dir}/{t}.parquet`")
    return spark.sql(sql)


def _bind(sql: str, table: str, source: str) -> str:
    return re.sub(rf"\b(FROM|JOIN) {table}\b", rf"\1 {source}", sql)


def duckdb_sql(name: str) -> str:
    return fixtures(DUCKDB)[name].replace("AS STRING", "AS VARCHAR")
