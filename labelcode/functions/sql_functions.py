"""The SQL surface: functions that inline into plans, and Arrow or table functions where SQL has no word for it."""

from __future__ import annotations

import numpy as np
import pandas as pd
from pyspark.sql import SparkSession
from pyspark.sql import functions as F

SQL_FUNCTIONS = {
    "hash_unit": "(tag STRING, a STRING, b STRING) RETURNS DOUBLE RETURN CAST(conv(substr(md5(concat_ws(':', tag, a, b)), 1, 8), 16, 10) AS BIGINT) / 4294967296.0D",
    "code_bit": "(label STRING, k INT, n_bits INT, seed INT) RETURNS INT RETURN CAST(pmod(CAST(conv(substr(md5(concat_ws(':', 'bit', seed, label, k)), 1, 8), 16, 10) AS BIGINT), n_bits) AS INT)",
    "hamming": "(a BIGINT, b BIGINT) RETURNS INT RETURN bit_count(a ^ b)",
    "f1": "(tp DOUBLE, fp DOUBLE, fn DOUBLE) RETURNS DOUBLE RETURN CASE WHEN 2 * tp + fp + fn > 0 THEN 2 * tp / (2 * tp + fp + fn) ELSE 0 END",
    "pair_rank": "(a INT, b INT, q INT) RETURNS INT RETURN CAST(a * q - a * (a + 1) / 2 + b - a - 1 AS INT)",
}


def label_pairs_type():
    from pyspark.sql.functions import udtf

    @udtf(returnType="src: int, dst: int")
    class LabelPairs:
        """All pairs src < dst of a sorted label array."""

        def eval(self, y: list[int]):
            for i, a in enumerate(y or ()):
                for b in y[i + 1 :]:
                    yield a, b

    return LabelPairs


def register(spark: SparkSession) -> None:
    """Makes the functions known to the session's SQL."""
    for name, body in SQL_FUNCTIONS.items():
        spark.sql(f"CREATE OR REPLACE TEMPORARY FUNCTION {name}{body}")
    spark.udtf.register("label_pairs", label_pairs_type())


@F.pandas_udf("double")
def vector_norm(v: pd.Series) -> pd.Series:
    return pd.Series([float(np.linalg.norm(np.asarray(x, float))) for x in v])


@F.pandas_udf("long")
def or_agg(v: pd.Series) -> int:
    return int(np.bitwise_or.reduce(v.to_numpy())) if len(v) else 0
