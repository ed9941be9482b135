"""Codebooks and encoding. A codebook has label_id, cluster_id, slot, k and bit, one row per label and k."""

from __future__ import annotations

import math

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..functions.hashing import draw

#: Codebook entries (labels * K) up to which a code travels inside the rows' own operator.
ROW_ENTRIES = 500_000


def identity(labels: DataFrame) -> DataFrame:
    """One bit per label, the label's own id."""
    zero = F.lit(0)
    return labels.select("label_id", F.col("label_id").alias("cluster_id"), zero.alias("slot"), zero.alias("k"), F.col("label_id").alias("bit"))


def random_hash(labels: DataFrame, n_bits: int, k: int, seed: int = 0, distinct: bool = False) -> DataFrame:
    """K hashed bits per label. With ``distinct`` a repeated bit is replaced by the next draw's."""
    if not distinct:
        tries = labels.select("label_id", "label", F.explode(F.sequence(F.lit(0), F.lit(k - 1))).alias("k"))
        return tries.select("label_id", F.lit(-1).alias("cluster_id"), F.lit(0).alias("slot"), "k", F.pmod(draw("bit", seed, F.col("label"), F.col("k")), F.lit(n_bits)).cast("int").alias("bit"))
    if k > n_bits:
        raise ValueError("more bits per label than bits")
    # enough draws that K distinct ones are all but sure; a label short of them fails loudly
    draws = F.transform(F.sequence(F.lit(0), F.lit(8 * k + 24)), lambda j: F.pmod(draw("bit", seed, F.col("label"), j), F.lit(n_bits)).cast("int"))
    uniq = labels.select("label_id", F.slice(F.array_distinct(draws), 1, k).alias("bits"))
    checked = F.when(F.size("bits") == k, F.col("bits")).otherwise(F.raise_error(F.lit("too few distinct bits")))
    return uniq.select("label_id", F.lit(-1).alias("cluster_id"), F.lit(0).alias("slot"), F.posexplode(checked).alias("k", "bit"))


def slots(clusters: DataFrame, labels: DataFrame, by: str = "freq", seed: int = 0) -> DataFrame:
    """clusters(label_id, cluster_id, slot): slot r is the r-th label of its cluster.

    ``by``: freq (frequent first), id, hash, or affinity (see ``affinity_slots``).
    """
    order = {"freq": [F.desc("freq"), F.col("label_id")], "id": [F.col("label_id")], "hash": [draw("slot", seed, F.col("label")), F.col("label_id")]}[by]
    w = Window.partitionBy("cluster_id").orderBy(*order)
    return clusters.select("label_id", "cluster_id").join(labels, "label_id").select("label_id", "cluster_id", (F.row_number().over(w) - 1).cast("int").alias("slot"))


def affinity_slots(clusters: DataFrame, kinds: DataFrame) -> DataFrame:
    """Labels of one kind (label_id, kind) share a slot over clusters where they can.

    A kind's slot is its rank among kinds; a cluster packs its labels in that order, so clusters with
    all kinds agree slot by slot.
    """
    ranked = kinds.select("kind").distinct().select("kind", F.row_number().over(Window.orderBy("kind")).alias("rank"))
    w = Window.partitionBy("cluster_id").orderBy("rank", "label_id")
    return clusters.join(kinds, "label_id").join(ranked, "kind").select("label_id", "cluster_id", (F.row_number().over(w) - 1).cast("int").alias("slot"))


def least_q(n_clusters: int, k: int) -> int:
    """Smallest Q >= K with C(Q, K) >= P."""
    q = k
    while math.comb(q, k) < n_clusters:
        q += 1
    return q


def plan(spark: SparkSession, n_clusters: int, n_slots: int, k: int) -> DataFrame:
    q = least_q(n_clusters, k)
    return spark.createDataFrame([(n_clusters, n_slots, k, q, n_slots * q, n_slots * math.comb(q, k))], "p int, r int, k int, q int, b int, capacity long")


def worth_it(n_labels: int, n_clusters: int, n_slots: int, k: int) -> bool:
    """Whether the clustered code has fewer bits than labels; otherwise use ``identity``."""
    return n_slots * least_q(n_clusters, k) < n_labels


def subsets(spark: SparkSession, q: int, k: int) -> DataFrame:
    """(rank, k, offset): the K-subsets of 0..Q-1 in lexicographic order.

    Built by joining offsets upwards, so it stays in the engine; it has C(Q, K) * K rows, about as
    many as there are clusters.
    """
    grid = spark.range(q).select(F.array(F.col("id").cast("int")).alias("s"))
    for _ in range(k - 1):
        grid = grid.select("s", F.explode(F.sequence(F.element_at("s", -1) + 1, F.lit(q))).alias("o")).where(F.col("o") < q).select(F.concat("s", F.array("o")).alias("s"))
    ranked = grid.select((F.row_number().over(Window.orderBy("s")) - 1).cast("int").alias("rank"), "s")
    return ranked.select("rank", F.posexplode("s").alias("k", "offset"))


def clustered(slotted: DataFrame, k: int, n_clusters: int | None = None, permute_seed: int | None = None, spread: bool = False) -> DataFrame:
    """The cluster-keyed code: cluster of rank p takes the p-th K-subset of every slot's Q bits.

    ``permute_seed`` gives every slot its own order of the subsets; ``spread`` (ours) takes
    subsets that overlap least first. The number of clusters is read once if not given.
    """
    spark = slotted.sparkSession
    p = n_clusters if n_clusters is not None else slotted.select("cluster_id").distinct().count()
    q = least_q(max(p, 1), k)
    ranks = slotted.select("cluster_id").distinct().select("cluster_id", (F.row_number().over(Window.orderBy("cluster_id")) - 1).cast("int").alias("rank"))
    subs = subsets(spark, q, k)
    placed = slotted.join(ranks, "cluster_id")
    if spread:
        packed = subs.groupBy("rank").agg(F.sort_array(F.collect_list("offset")).alias("s"))
        gap = F.element_at("s", -1) - F.element_at("s", 1)
        order = packed.select((F.row_number().over(Window.orderBy(F.pmod(F.element_at("s", 1), F.lit(k)), gap, "s")) - 1).cast("int").alias("rank"), "s")
        subs = order.select("rank", F.posexplode("s").alias("k", "offset"))
    if permute_seed is not None:
        n_slots = slotted.agg(F.max("slot").alias("m")).first().m
        all_ranks = subs.select("rank").distinct().select("rank", F.explode(F.sequence(F.lit(0), F.lit(n_slots or 0))).alias("slot"))
        w = Window.partitionBy("slot").orderBy(draw("perm", permute_seed, F.col("slot"), F.col("rank")), "rank")
        own = all_ranks.select("slot", F.col("rank").alias("_subset"), (F.row_number().over(w) - 1).cast("int").alias("rank"))
        placed = placed.join(own, ["slot", "rank"]).drop("rank").withColumnRenamed("_subset", "rank")
    return placed.join(subs, "rank").select("label_id", "cluster_id", "slot", "k", (F.col("slot") * q + F.col("offset")).cast("int").alias("bit"))


def encode(y: DataFrame, codebook: DataFrame, form: str = "bits") -> DataFrame:
    """Disjunction of the labels' codes: 'long' (ex_id, bit), 'bits' sorted array, 'words' 64-bit words, 'bitmap'.

    Repeats within a partition go before the shuffle (partial distinct).
    """
    long = y.select("ex_id", "label_id").join(codebook.select("label_id", "bit"), "label_id").select("ex_id", "bit").distinct()
    if form == "long":
        return long
    if form == "bits":
        return long.groupBy("ex_id").agg(F.sort_array(F.collect_set("bit")).alias("bits"))
    if form == "words":
        word = long.select("ex_id", F.floor(F.col("bit") / 64).cast("int").alias("word"), F.expr("shiftleft(1L, pmod(bit, 64))").alias("m"))
        return word.groupBy("ex_id", "word").agg(F.bit_or("m").alias("mask"))
    if form == "bitmap":
        return long.groupBy("ex_id").agg(F.bitmap_construct_agg(F.col("bit").cast("long")).alias("bitmap"))
    raise ValueError(form)


def code_array(codebook: DataFrame) -> DataFrame:
    """One row: codes, an array indexed by label_id of each label's distinct bits. L * K integers, for small L."""
    per = codebook.groupBy("label_id").agg(F.sort_array(F.collect_set("bit")).alias("bits"))
    return per.agg(F.sort_array(F.collect_list(F.struct("label_id", "bits"))).alias("all")).select(F.transform("all", lambda x: x["bits"]).alias("codes"))


def encode_row(packed: DataFrame, codebook: DataFrame) -> DataFrame:
    """Packed label sets to bits inside the row: no shuffle of examples. Needs dense label ids.

    The codes travel beside every row, so their number is checked: beyond ROW_ENTRIES the join of ``encode`` takes over.
    """
    if codebook.limit(ROW_ENTRIES + 1).count() > ROW_ENTRIES:
        return encode(packed.select("ex_id", F.explode("y").alias("label_id")), codebook)
    codes = code_array(codebook)
    return packed.crossJoin(F.broadcast(codes)).select("ex_id", F.sort_array(F.array_distinct(F.flatten(F.transform("y", lambda l: F.get(F.col("codes"), l))))).alias("bits"))


def validate(codebook: DataFrame, k: int) -> DataFrame:
    """Violations of the two conditions: (kind, a, b, shared). Empty for a right code.

    Labels of one cluster share no bit; labels of two clusters share fewer than K.
    """
    c = codebook.select("label_id", "cluster_id", "bit").distinct()
    left, right = c.select("bit", F.col("label_id").alias("a"), F.col("cluster_id").alias("ca")), c.select("bit", F.col("label_id").alias("b"), F.col("cluster_id").alias("cb"))
    pairs = left.join(right, "bit").where("a < b").groupBy("a", "b", (F.col("ca") == F.col("cb")).alias("same")).agg(F.count("*").alias("shared"))
    return pairs.where((F.col("same") & (F.col("shared") >= 1)) | (~F.col("same") & (F.col("shared") >= k))).select(F.when(F.col("same"), "inside").otherwise("across").alias("kind"), "a", "b", "shared")


def compression(codebook: DataFrame, k: int) -> DataFrame:
    """b, b/l, the ideal sqrt(2/P), q/p, unused subsets and balance of the clusters."""
    per = codebook.groupBy("cluster_id").agg(F.count_distinct("label_id").alias("size"))
    shape = per.agg(F.count("*").alias("p"), F.max("size").alias("r"), F.sum("size").alias("l"))
    q = F.lit(k)
    binom = lambda n: F.aggregate(F.sequence(F.lit(1), F.lit(k)), F.lit(1.0), lambda s, i: s * (n - k + i) / i)
    grid = shape.select("*", F.explode(F.sequence(q.cast("long"), F.col("p") + k)).alias("q")).withColumn("c", F.round(binom(F.col("q"))).cast("long")).where(F.col("c") >= F.col("p"))
    best = grid.groupBy("p", "r", "l").agg(F.min("q").alias("q"), F.min_by("c", "q").alias("c"))
    return best.select(
        "p", "r", "l", "q", (F.col("r") * F.col("q")).alias("b"), F.round(F.col("r") * F.col("q") / F.col("l"), 6).alias("ratio"), F.round(F.sqrt(2 / F.col("p")), 6).alias("ideal"),
        F.round(F.col("q") / F.col("p"), 6).alias("q_over_p"), (F.col("c") - F.col("p")).alias("slack"), F.round(F.col("l") / (F.col("p") * F.col("r")), 6).alias("balance"),
    )


def theory(spark: SparkSession, n_bits: list[int], ks: list[int], cards: list[int] | DataFrame) -> DataFrame:
    """False-positive rate of the random code: exact for uniform hashing, the best K, and the bound at it. ``cards``: set sizes, or a table of them (c)."""
    cols = [vs if isinstance(vs, DataFrame) else spark.createDataFrame([(v,) for v in vs], f"{n} int") for n, vs in (("b", n_bits), ("k", ks), ("c", cards))]
    g = cols[0].crossJoin(cols[1]).crossJoin(cols[2])
    rate = F.pow(1 - F.pow(1 - 1 / F.col("b"), F.col("k") * F.col("c")), F.col("k"))
    best = F.col("b") / F.col("c") * math.log(2)
    return g.select("b", "k", "c", F.round(rate, 9).alias("rate"), F.round(best, 6).alias("best_k"), F.round(F.pow(F.lit(0.5), best), 9).alias("bound"))


def inverted(codebook: DataFrame) -> DataFrame:
    """The inverted table (bit, labels), both from 1."""
    return codebook.groupBy((F.col("bit") + 1).alias("bit")).agg(F.concat_ws(",", F.transform(F.sort_array(F.collect_list(F.col("label_id") + 1)), lambda x: x.cast("string"))).alias("labels"))


def worked_example(spark: SparkSession) -> DataFrame:
    """30 labels in 15 clusters {p, p + 15}, K = 2: the inverted table (bit, labels), both from 1."""
    ids = spark.range(30).select(F.col("id").cast("int").alias("label_id"))
    slotted = ids.select("label_id", (F.col("label_id") % 15).cast("int").alias("cluster_id"), F.floor(F.col("label_id") / 15).cast("int").alias("slot"))
    return inverted(clustered(slotted, 2, 15))
