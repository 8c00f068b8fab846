"""SQL surface: functions for small inputs and ad-hoc use. The DataFrame API is the way at scale."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from strandsift.functions.patterns import motif
from strandsift.operators.state_filter import elementwise


def hamming_at():
    """Pandas UDF hamming_at(text, pattern, start): differing letters of the pattern laid at a 1-based start; null where it does not fit."""

    @F.pandas_udf("int")
    def count(text: pd.Series, pattern: pd.Series, start: pd.Series) -> pd.Series:
        out = []
        for t, p, s in zip(text, pattern, start):
            own = None if t is None or p is None or pd.isna(s) else t[int(s) - 1 : int(s) - 1 + len(p)]
            out.append(None if own is None or s < 1 or len(own) != len(p) else sum(a != b for a, b in zip(own, p)))
        return pd.Series(out, dtype="Int32")

    return count


def code_share():
    """Grouped-aggregate pandas UDF code_share(code): share of codes that are not 0."""

    @F.pandas_udf("double")
    def share(code: pd.Series) -> float:
        return float((code != 0).mean())

    return share


class _Search:
    def eval(self, text: str, pattern: str, k: int):
        if text is not None and pattern is not None:
            query = motif(pattern, k or 0)
            values = np.frombuffer(text.encode("latin-1", "replace"), np.uint8)
            for start, wrong in zip(*elementwise(values, query.only, query.k)):
                yield int(start) + 1, int(start) + len(query.only), int(wrong)


def register(spark: SparkSession) -> None:
    """hamming_at, code_share and the table function subseq_search(text, motif, k) for SQL."""
    spark.udf.register("hamming_at", hamming_at())
    spark.udf.register("code_share", code_share())
    spark.udtf.register("subseq_search", F.udtf(_Search, returnType="start_pos bigint, end_pos bigint, mismatches int"))
