"""Looking at physical plans: which operators a query runs, what reaches the scan."""

from __future__ import annotations

from pyspark.sql import DataFrame


def physical(df: DataFrame) -> str:
    """The formatted physical plan as text."""
    return df._jdf.queryExecution().explainString(df.sparkSession._jvm.org.apache.spark.sql.execution.ExplainMode.fromString("formatted"))


def pushed(df: DataFrame) -> list[str]:
    """Filters that reach a scan."""
    return [x.strip() for x in physical(df).splitlines() if x.startswith("PushedFilters")]
