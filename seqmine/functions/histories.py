"""Two sources of purchases, customer by customer (plain functions, which workers import by themselves)."""

from __future__ import annotations

import pandas as pd
from pyspark.sql import DataFrame


def both_histories(a: pd.DataFrame, b: pd.DataFrame) -> pd.DataFrame:
    """Of two cogrouped purchase histories (cid, t, item): how many transactions each has, and the items in both."""
    cid = (a if len(a) else b)["cid"].iloc[0]
    return pd.DataFrame({"cid": [cid], "first": [a["t"].nunique()], "second": [b["t"].nunique()], "common": [len(set(a["item"]) & set(b["item"]))]})


def cogrouped(a: DataFrame, b: DataFrame) -> DataFrame:
    """(cid, first, second, common) over two sources of purchases, customers of either one included."""
    kind = "cid long, first long, second long, common long"
    return a.groupBy("cid").cogroup(b.groupBy("cid")).applyInPandas(both_histories, kind)
