"""Matrices from the given tables: element relations (i, j, v BIGINT) as SQL both engines read.

Each entry is a query text with tables in braces.  `@ranked(table, column)@` stands for the distinct
keys of a column with their rank; null keys take no part.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from tilecurve.io.source import ranked_keys


def fold_a(n: int) -> str:
    return f"SELECT l_orderkey % {n} AS i, (l_partkey + 7 * l_linenumber) % {n} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {{lineitem}} GROUP BY 1, 2"


def fold_b(n: int) -> str:
    return f"SELECT l_partkey % {n} AS i, l_orderkey % {n} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {{lineitem}} GROUP BY 1, 2"


def fold(m: int, n: int, side: str = "a") -> str:
    """A rectangular fold."""
    if side == "a":
        return f"SELECT l_orderkey % {m} AS i, (l_partkey + 7 * l_linenumber) % {n} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {{lineitem}} GROUP BY 1, 2"
    return f"SELECT l_partkey % {m} AS i, l_orderkey % {n} AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {{lineitem}} GROUP BY 1, 2"


def hashed_terms(table: str, key: str, n: int) -> str:
    """Counts of space-separated tokens by the first eight hex digits of their md5, modulo n."""
    return f"""SELECT {key} AS i, bucket AS j, count(*) AS v FROM (SELECT {key}, @hash(tok)@ % {n} AS bucket FROM (SELECT {key}, @explode(text)@ AS tok FROM {{{table}}}) t) u GROUP BY 1, 2"""


EMB = "SELECT vec_id AS i, CAST(p AS BIGINT) AS j, CAST(x AS DOUBLE) AS v FROM @posexplode(embeddings, vec_id, embedding)@"
EMBQ = "SELECT vec_id AS i, CAST(p AS BIGINT) AS j, CAST(floor(1000 * CAST(x AS DOUBLE)) AS BIGINT) AS v FROM @posexplode(embeddings, vec_id, embedding)@"
QTY = "SELECT l_partkey AS i, l_suppkey AS j, CAST(sum(l_quantity) AS BIGINT) AS v FROM {lineitem} GROUP BY 1, 2"
USER_TYPE = "SELECT user_id AS i, CAST(rank AS BIGINT) AS j, count(*) AS v FROM {events} JOIN @ranked(events, event_type)@ k ON event_type = key GROUP BY 1, 2"
USER_HOUR = "SELECT user_id AS i, CAST(@hours(ts)@ AS BIGINT) AS j, count(*) AS v FROM {events} GROUP BY 1, 2"
CUST_MONTH = "SELECT o_custkey AS i, CAST((year(o_orderdate) - 1995) * 12 + month(o_orderdate) - 1 AS BIGINT) AS j, CAST(sum(floor(o_totalprice / 1000)) AS BIGINT) AS v FROM {orders} GROUP BY 1, 2"
SIZE_BRAND = "SELECT CAST(p_size - 1 AS BIGINT) AS i, CAST(rank AS BIGINT) AS j, count(*) AS v FROM {part} JOIN @ranked(part, p_brand)@ k ON p_brand = key GROUP BY 1, 2"
REG_NAT = "SELECT CAST(n_regionkey AS BIGINT) AS i, CAST(n_nationkey AS BIGINT) AS j, CAST(1 AS BIGINT) AS v FROM {nation}"
NAT_CUST = "SELECT CAST(c_nationkey AS BIGINT) AS i, c_custkey AS j, CAST(1 AS BIGINT) AS v FROM {customer}"
NAT_SUPP = "SELECT CAST(s_nationkey AS BIGINT) AS i, s_suppkey AS j, CAST(1 AS BIGINT) AS v FROM {supplier}"
CUST_SEG = "SELECT c_custkey AS i, CAST(rank AS BIGINT) AS j, CAST(1 AS BIGINT) AS v FROM {customer} JOIN @ranked(customer, c_mktsegment)@ k ON c_mktsegment = key"
DOC_LABEL = "SELECT doc_id AS i, CAST(0 AS BIGINT) AS j, CAST(quality AS BIGINT) AS v FROM {labels} WHERE quality <> 0 UNION ALL SELECT doc_id, 1, CAST(toxic AS BIGINT) FROM {labels} WHERE toxic <> 0 UNION ALL SELECT doc_id, 2, 1 FROM {labels}"
SOURCE_DOC = "SELECT CAST(rank AS BIGINT) AS i, doc_id AS j, CAST(1 AS BIGINT) AS v FROM {documents} JOIN @ranked(documents, source)@ k ON source = key"
DOC_TERM = hashed_terms("documents", "doc_id", 64)
BENCH_TERM = hashed_terms("benchmark", "item_id", 64)
CONV_TERM = hashed_terms("conversations", "conv_id", 64)
CONV_ROLE = "SELECT conv_id AS i, CAST(rank AS BIGINT) AS j, CAST(1 AS BIGINT) AS v FROM {conversations} JOIN @ranked(conversations, role)@ k ON role = key"
PAGE_TAG = """SELECT page_id AS i, bucket AS j, count(*) AS v FROM (SELECT page_id, @hash(tok)@ % 64 AS bucket FROM (SELECT page_id, @tags(html)@ AS tok FROM {pages}) t) u GROUP BY 1, 2"""

# fixed values: the few spellings in which the two engines differ
_SPELLED = {
    "spark": {
        r"@ranked\((\w+), (\w+)\)@": r"{ranked__\1__\2}",
        r"@hash\((\w+)\)@": r"CAST(conv(substring(md5(\1), 1, 8), 16, 10) AS BIGINT)",
        r"@explode\((\w+)\)@": r"explode(split(\1, ' '))",
        r"@tags\((\w+)\)@": r"explode(regexp_extract_all(\1, '<([a-z0-9]+)', 1))",
        r"@hours\((\w+)\)@": r"timestampdiff(HOUR, TIMESTAMP_NTZ '2024-01-01 00:00:00', CAST(\1 AS TIMESTAMP_NTZ))",
        r"@posexplode\((\w+), (\w+), (\w+)\)@": r"(SELECT \2, posexplode(\3) AS (p, x) FROM {\1}) t",
    },
    "duckdb": {
        r"@ranked\((\w+), (\w+)\)@": r"(SELECT key, row_number() OVER (ORDER BY key) - 1 AS rank FROM (SELECT DISTINCT \2 AS key FROM {\1} WHERE \2 IS NOT NULL))",
        r"@hash\((\w+)\)@": r"CAST('0x' || substr(md5(\1), 1, 8) AS BIGINT)",
        r"@explode\((\w+)\)@": r"unnest(string_split(\1, ' '))",
        r"@tags\((\w+)\)@": r"unnest(regexp_extract_all(\1, '<([a-z0-9]+)', 1))",
        r"@hours\((\w+)\)@": r"(CAST(floor(epoch(\1)) AS BIGINT) - 1704067200) // 3600",
        r"@posexplode\((\w+), (\w+), (\w+)\)@": r"(SELECT \2, unnest(range(len(\3))) AS p, unnest(\3) AS x FROM {\1}) t",
    },
}


def spelled(query: str, engine: str) -> str:
    for pattern, text in _SPELLED[engine].items():
        query = re.sub(pattern, text, query)
    return query


def duck(query: str) -> str:
    return re.sub(r"\{(\w+)\}", r"\1", spelled(query, "duckdb"))


def load(spark: SparkSession, sf_dir: str, query: str) -> DataFrame:
    text = spelled(query, "spark")
    read = lambda t: spark.read.parquet(f"{sf_dir}/{t}.parquet")
    tables = {t: ranked_keys(read(t.split("__")[1]), t.split("__")[2]) if t.startswith("ranked__") else read(t) for t in set(re.findall(r"\{(\w+)\}", text))}
    return spark.sql(text, **tables)
