"""Functions for SQL users and for tables that built-in functions don't cover."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def register_sql(spark: SparkSession, rules: DataFrame | None = None, view: str = "tie_rules") -> None:
    """SQL functions nhp(supp, supp_lw, heff) and confidence(supp, supp_lw), and the rules as a view."""
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION confidence(supp BIGINT, supp_lw BIGINT) RETURNS DOUBLE RETURN CASE WHEN supp_lw <> 0 THEN CAST(supp AS DOUBLE) / CAST(supp_lw AS DOUBLE) END")
    spark.sql("CREATE OR REPLACE TEMPORARY FUNCTION nhp(supp BIGINT, supp_lw BIGINT, heff BIGINT) RETURNS DOUBLE RETURN CASE WHEN supp_lw <> heff THEN CAST(supp AS DOUBLE) / CAST(supp_lw - heff AS DOUBLE) END")
    if rules is not None:
        rules.createOrReplaceTempView(view)


def entropy_of():
    """A grouped aggregate: entropy in bits of the counts of a group (one row a value, so groups are small)."""

    @F.pandas_udf("double")
    def entropy(counts: pd.Series) -> float:
        import numpy as np

        p = np.sort(counts.to_numpy(np.float64))
        p = p[p > 0] / p.sum()
        return float(-(p * np.log2(p)).sum())

    return entropy


def submasks_of():
    """A table function: every sub-mask of a mask, with its number of attributes."""

    class SubMasks:
        def eval(self, mask: int):
            sub = mask
            while sub is not None:
                yield sub, sub.bit_count()
                sub = (sub - 1) & mask if sub else None

    return F.udtf(SubMasks, returnType="sub int, size int")
