"""Choices that depend on sizes, made before a plan is built."""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..operators import codes, decode


def choose_decode(p: DataFrame, codebook: DataFrame, n_bits: int, q: int, reuses_subsets: bool = True) -> DataFrame:
    """(ex_id, cluster_id, s): inside the row where a cluster's subset is the same in each slot (few clusters, checked there), else by joins."""
    if reuses_subsets:
        return decode.elect_counters(p.groupBy("ex_id").agg(F.collect_list("bit").alias("bits")), codebook, n_bits, q)
    return decode.elect(p, codebook)


def choose_code(n_labels: int, n_clusters: int, n_slots: int, k: int) -> str:
    """'clustered' if it saves bits, else 'identity'."""
    return "clustered" if codes.worth_it(n_labels, n_clusters, n_slots, k) else "identity"
