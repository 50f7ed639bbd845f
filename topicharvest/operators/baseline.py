"""Selection baselines: nearest neighbours by example, keywords."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F


def knn(vectors: DataFrame, query: list[float], k: int, metric: str = "l2") -> DataFrame:
    """vec_id, dist: the k objects nearest to an example."""
    q = F.array(*[F.lit(float(x)) for x in query])
    x = F.transform("embedding", lambda v: v.cast("double"))
    dot = lambda a, b: F.aggregate(F.zip_with(a, b, lambda u, v: u * v), F.lit(0.0), lambda s, y: s + y)
    if metric == "l2":
        d = F.sqrt(F.aggregate(F.zip_with(x, q, lambda u, v: (u - v) * (u - v)), F.lit(0.0), lambda s, y: s + y))
    else:
        d = 1 - dot(x, q) / F.sqrt(dot(x, x) * dot(q, q))
    return vectors.select("vec_id", d.alias("dist")).orderBy("dist", "vec_id").limit(k)


def keyword_select(docs: DataFrame, prefixes: list[str]) -> DataFrame:
    """doc_id of documents with a word that begins with one of the prefixes."""
    import re

    # the border is spelled out: engines differ on what \b takes next to letters beyond ASCII
    pattern = r"(^|[^\p{L}\p{N}_])(?i:" + "|".join(re.escape(p) for p in prefixes) + ")"
    return docs.filter(F.col("text").rlike(pattern)).select("doc_id")
