"""Products that answer questions about the tables: similarities, overlaps, correlations."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from tilecurve.multiply.gemm import gram_elements, gram_sums, gram_top
from tilecurve.workloads import sources as src
from tilecurve.workloads.query_products import pair, product_sql, swapped

QUERIES: dict = {}
SQL: dict = {}


def gram(query: str, names: tuple[str, str] = ("i", "j"), upper: bool = False, transposed: bool = False, bands: bool = False, **options):
    """query times its transpose (transposed: the other way round), with named columns.  upper: i < j only; bands: by bands of rows, as upper always is."""
    if upper or bands:

        def half(spark: SparkSession, sf_dir: str) -> DataFrame:
            x = src.load(spark, sf_dir, swapped(query) if transposed else query)
            out = gram_elements(x, upper, whole=True)
            return out.select(F.col("i").alias(names[0]), F.col("j").alias(names[1]), "v")

        return half
    a, b = (swapped(query), query) if transposed else (query, swapped(query))
    multiply = pair(a, b, **options)

    def run(spark: SparkSession, sf_dir: str) -> DataFrame:
        out = multiply(spark, sf_dir)
        return out.select(F.col("i").alias(names[0]), F.col("j").alias(names[1]), "v")

    return run


def gram_sql(query: str, names: tuple[str, str] = ("i", "j"), upper: bool = False, transposed: bool = False) -> str:
    a, b = (swapped(query), query) if transposed else (query, swapped(query))
    return f"SELECT i AS {names[0]}, j AS {names[1]}, v FROM ({product_sql(a, b)}){' WHERE i < j' if upper else ''}"


GRAMS = {
    "gram_embeddings": (src.EMBQ, {}),
    "covariance_embeddings": (src.EMBQ, {"transposed": True}),
    "cosupply": (src.QTY, {"transposed": True, "names": ("supp_a", "supp_b")}),
    "user_cooccurrence": (src.USER_HOUR, {"names": ("u1", "u2"), "upper": True}),
    "doc_similarity": (src.DOC_TERM, {"names": ("a", "b"), "upper": True}),
    "page_tag_similarity": (src.PAGE_TAG, {"names": ("a", "b"), "upper": True}),
    "conv_similarity": (src.CONV_TERM, {"names": ("a", "b"), "upper": True}),
    "month_correlation": (src.CUST_MONTH, {"transposed": True, "names": ("m1", "m2")}),
    "brand_size": (src.SIZE_BRAND, {"transposed": True, "names": ("brand_a", "brand_b")}),
    "role_pairs": (src.CONV_ROLE, {"transposed": True, "names": ("role_a", "role_b")}),
}
for _name, (_query, _options) in GRAMS.items():
    QUERIES[_name] = gram(_query, bands=_name in ("gram_embeddings", "cosupply"), **_options)
    SQL[_name] = gram_sql(_query, **_options)


def cobuy(spark: SparkSession, sf_dir: str) -> DataFrame:
    """For each part, how many other parts share a supplier with it and the sum of their products."""
    sums = gram_sums(src.load(spark, sf_dir, src.QTY))
    return sums.select(F.col("i").alias("part"), "others", F.round("total").cast("bigint").alias("total"))


QUERIES["cobuy"] = cobuy
SQL["cobuy"] = f"SELECT i AS part, count(*) AS others, CAST(sum(v) AS BIGINT) AS total FROM ({gram_sql(src.QTY)}) WHERE i <> j GROUP BY 1"


def cosine_topk(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The five nearest vectors of each (stored vectors have unit length): the best are taken band by band."""
    g = gram_top(src.load(spark, sf_dir, src.EMBQ), most=5)
    return g.select("i", F.col("rank").cast("bigint").alias("rk"), "j", F.round("v").cast("bigint").alias("v"))


QUERIES["cosine_topk"] = cosine_topk
SQL["cosine_topk"] = f"SELECT i, rk, j, v FROM (SELECT *, row_number() OVER (PARTITION BY i ORDER BY v DESC, j) AS rk FROM ({gram_sql(src.EMBQ)}) WHERE i <> j) WHERE rk <= 5"


def _crossed(a: str, b: str, names: tuple[str, str]):
    multiply = pair(a, b)
    return lambda s, d: multiply(s, d).select(F.col("i").alias(names[0]), F.col("j").alias(names[1]), "v")


QUERIES["doc_bench_overlap"] = _crossed(src.DOC_TERM, swapped(src.BENCH_TERM), ("doc_id", "item_id"))
SQL["doc_bench_overlap"] = f"SELECT i AS doc_id, j AS item_id, v FROM ({product_sql(src.DOC_TERM, swapped(src.BENCH_TERM))})"
QUERIES["label_by_source"] = _crossed(src.SOURCE_DOC, src.DOC_LABEL, ("source", "lbl"))
SQL["label_by_source"] = f"SELECT i AS source, j AS lbl, v FROM ({product_sql(src.SOURCE_DOC, src.DOC_LABEL)})"
QUERIES["supplier_regions"] = _crossed(src.REG_NAT, src.NAT_SUPP, ("region", "supplier"))
SQL["supplier_regions"] = "SELECT CAST(n_regionkey AS BIGINT) AS region, s_suppkey AS supplier, CAST(1 AS BIGINT) AS v FROM supplier JOIN nation ON n_nationkey = s_nationkey"
QUERIES["user_type_profile"] = _crossed(swapped(src.USER_TYPE), src.USER_HOUR, ("event_type", "hour"))
SQL["user_type_profile"] = f"SELECT i AS event_type, j AS hour, v FROM ({product_sql(swapped(src.USER_TYPE), src.USER_HOUR)})"
