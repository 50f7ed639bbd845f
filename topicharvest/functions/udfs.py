"""Functions for ad-hoc SQL: Python forms beside the native expressions, and views over scored documents."""

from __future__ import annotations

from urllib.parse import urljoin

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T


@F.pandas_udf(T.StringType())
def url_resolve(base: pd.Series, href: pd.Series) -> pd.Series:
    """General resolution of a relative link."""
    return pd.Series([None if b is None or h is None else urljoin(b, h) for b, h in zip(base, href, strict=True)])


@F.pandas_udf(T.DoubleType())
def log_sum_exp_agg(values: pd.Series) -> float:
    """Grouped aggregate; the native form is a maximum and a sum of exponentials."""
    top = values.max()
    return float(top + np.log(np.exp(values - top).sum()))


@F.udtf(returnType=T.StructType().add("prefix", T.StringType()).add("depth", T.IntegerType()))
class UrlPrefixes:
    def eval(self, url: str):
        if url and "://" in url:
            root, _, path = url.partition("://")[2].partition("/")
            parts = [x for x in path.split("?")[0].split("#")[0].split("/") if x]
            scheme = url.partition("://")[0]
            for i in range(len(parts) - 1, -1, -1):
                yield f"{scheme}://{root}/" + "".join(x + "/" for x in parts[:i]), i


@F.udtf(returnType=T.StructType().add("url", T.StringType()))
class ExtractLinks:
    def eval(self, html: str, base: str):
        import re

        for x in re.findall(r'href="([^"]+)"', html or ""):
            yield urljoin(base or "", x)


def register(spark: SparkSession) -> None:
    spark.udf.register("url_resolve", url_resolve)
    spark.udf.register("log_sum_exp", log_sum_exp_agg)
    spark.udtf.register("url_prefixes", UrlPrefixes)
    spark.udtf.register("extract_links", ExtractLinks)


def register_views(relevance: DataFrame, topics: DataFrame) -> None:
    """Views `relevance_of` and `topic_of` for ad-hoc SQL."""
    relevance.createOrReplaceTempView("relevance_of")
    topics.createOrReplaceTempView("topic_of")


def length_variants():
    """The length of a text as a plain, an Arrow-optimised and a pandas UDF, for comparison."""

    def size(x: str) -> int:
        return None if x is None else len(x)

    vectorised = F.pandas_udf(lambda x: x.str.len().astype("Int64"), "long")
    return F.udf(size, "long", useArrow=False), F.udf(size, "long", useArrow=True), vectorised
