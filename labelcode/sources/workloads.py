"""Label-set relations Y(ex_id, label, cluster) on the given tables; all lazy.

``cluster`` is the natural group of a label, null where there is none.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import unit


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def _order_lines(spark: SparkSession, d: str) -> DataFrame:
    orders = table(spark, d, "orders").select("o_orderkey", "o_custkey")
    lines = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"), "l_partkey", "l_suppkey")
    return lines.join(orders, "o_orderkey")


def basket(spark: SparkSession, d: str, by: str = "type", hubs: bool = False) -> DataFrame:
    """Brands or types bought in an order, keyed by the customer's nation: exactly exclusive groups.

    With ``hubs`` the order's priority and status are labels too; they meet everything.
    """
    what = {"type": "p_type", "brand": "p_brand"}[by]
    part = table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), what)
    customer = table(spark, d, "customer").select(F.col("c_custkey").alias("o_custkey"), "c_nationkey")
    y = _order_lines(spark, d).join(part, "l_partkey").join(customer, "o_custkey").select(
        F.col("o_orderkey").alias("ex_id"), F.concat_ws(":", F.col("c_nationkey").cast("string"), F.col(what)).alias("label"), F.col("c_nationkey").alias("cluster")
    ).distinct()
    if not hubs:
        return y
    with_lines = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("o_orderkey"))
    tags = table(spark, d, "orders").select("o_orderkey", "o_orderpriority", "o_orderstatus").join(with_lines, "o_orderkey", "left_semi")
    tags = tags.select(F.col("o_orderkey").alias("ex_id"), F.explode(F.array(F.concat(F.lit("prio:"), "o_orderpriority"), F.concat(F.lit("status:"), "o_orderstatus"))).alias("label"))
    return y.unionByName(tags.withColumn("cluster", F.lit(None).cast("int")))


def user_day(spark: SparkSession, d: str) -> DataFrame:
    """Event types of a user on a day: as many groups as users."""
    e = table(spark, d, "events")
    day = F.datediff(F.to_date("ts"), F.lit("2024-01-01").cast("date"))
    return e.select((F.col("user_id") * 100000 + day).alias("ex_id"), F.concat_ws(":", F.col("user_id").cast("string"), "event_type").alias("label"), F.col("user_id").cast("int").alias("cluster")).distinct()


def tokens(spark: SparkSession, d: str, only: DataFrame | None = None) -> DataFrame:
    """(doc_id, word, tf): lower-case words of four letters or more, of all documents or those of ``only`` (doc_id).

    What is dealt out by document is its text, so that its words are counted where they are.
    """
    docs = table(spark, d, "documents").select("doc_id", F.lower("text").alias("text"))
    docs = docs.repartition("doc_id") if only is None else docs.join(F.broadcast(only), "doc_id", "left_semi")
    words = docs.select("doc_id", F.explode(F.regexp_extract_all("text", F.lit(r"(\p{L}{4,})"), 1)).alias("word"))
    return words.groupBy("doc_id", "word").agg(F.count("*").alias("tf"))


def keyword_ranks(spark: SparkSession, d: str, top_n: int) -> DataFrame:
    """(doc_id, word, place): words among the most frequent ``top_n`` by TF-IDF within the document."""
    tf = tokens(spark, d)
    df = tf.groupBy("word").agg(F.sum("tf").alias("total"), F.count("*").alias("df"))
    kept = df.orderBy(F.desc("total"), "word").limit(top_n).withColumn("_n", F.lit(None))
    n_docs = table(spark, d, "documents").agg(F.count("*").alias("n"))
    scored = tf.join(kept.drop("_n"), "word").crossJoin(F.broadcast(n_docs)).withColumn("w", F.round(F.col("tf") * F.log(F.col("n") / F.col("df")), 9))
    from pyspark.sql import Window

    place = F.row_number().over(Window.partitionBy("doc_id").orderBy(F.desc("w"), "word"))
    return scored.select("doc_id", "word", place.alias("place"))


def doc_keywords(spark: SparkSession, d: str, top_n: int = 300, k: int = 3) -> DataFrame:
    return keyword_ranks(spark, d, top_n).where(F.col("place") <= k).select(F.col("doc_id").alias("ex_id"), F.col("word").alias("label"), F.lit(None).cast("int").alias("cluster"))


def doc_topic(spark: SparkSession, d: str, top_n: int = 1000) -> DataFrame:
    second = (F.col("place") == 2) & (unit("second", F.col("doc_id")) < 0.1)
    return keyword_ranks(spark, d, top_n).where((F.col("place") == 1) | second).select(F.col("doc_id").alias("ex_id"), F.col("word").alias("label"), F.lit(None).cast("int").alias("cluster"))


def doc_tags(spark: SparkSession, d: str, hubs: bool = False) -> DataFrame:
    docs = table(spark, d, "documents")
    band = F.expr("CASE WHEN n_chars < 200 THEN 's' WHEN n_chars < 1000 THEN 'm' WHEN n_chars < 5000 THEN 'l' ELSE 'x' END")
    tags = [F.concat_ws(":", "source", "lang"), F.concat_ws(":", "source", band)]
    if not hubs:
        return docs.select(F.col("doc_id").alias("ex_id"), F.explode(F.array(*tags)).alias("label"), F.regexp_extract("source", r"(\d+)", 1).cast("int").alias("cluster"))
    docs = docs.join(table(spark, d, "labels"), "doc_id", "left")
    tags += [F.concat(F.lit("lang:"), "lang"), F.concat(F.lit("quality:"), F.col("quality").cast("string")), F.concat(F.lit("toxic:"), F.col("toxic").cast("string"))]
    long = docs.select(F.col("doc_id").alias("ex_id"), F.explode(F.array(*tags)).alias("label"), F.regexp_extract("source", r"(\d+)", 1).cast("int").alias("_c"))
    return long.where("label is not null").select("ex_id", "label", F.when(F.col("label").startswith("src"), F.col("_c")).alias("cluster"))


def vectors(spark: SparkSession, d: str) -> DataFrame:
    v = table(spark, d, "embeddings").select("vec_id", "label", (F.element_at("embedding", 1) > 0).alias("up"))
    own = F.concat(F.lit("class:"), F.col("label").cast("string"))
    tags = F.when(F.col("up"), F.array(own, F.concat(own, F.lit(":up")))).otherwise(F.array(own))
    return v.select(F.col("vec_id").alias("ex_id"), F.explode(tags).alias("tag"), F.col("label").alias("cluster")).withColumnRenamed("tag", "label")


def part_facets(spark: SparkSession, d: str) -> DataFrame:
    p = table(spark, d, "part")
    word = lambda i: F.element_at(F.split("p_name", " "), i)
    facets = F.array(*[F.concat_ws(":", "p_brand", x) for x in (F.col("p_type"), word(1), word(2))])
    return p.select(F.col("p_partkey").alias("ex_id"), F.explode(facets).alias("label"), F.regexp_extract("p_brand", r"(\d+)", 1).cast("int").alias("cluster")).distinct()


def supplier_mix(spark: SparkSession, d: str) -> DataFrame:
    """Types of an order's lines keyed by the supplier's nation: breaks exclusivity on purpose."""
    part = table(spark, d, "part").select(F.col("p_partkey").alias("l_partkey"), "p_type")
    supplier = table(spark, d, "supplier").select(F.col("s_suppkey").alias("l_suppkey"), "s_nationkey")
    lines = table(spark, d, "lineitem").select(F.col("l_orderkey").alias("ex_id"), "l_partkey", "l_suppkey")
    return lines.join(part, "l_partkey").join(supplier, "l_suppkey").select("ex_id", F.concat_ws(":", F.col("s_nationkey").cast("string"), "p_type").alias("label"), F.col("s_nationkey").alias("cluster")).distinct()


def planted(spark: SparkSession, clusters: int, slots: int, n: int | DataFrame, card: int = 2, leak: float = 0.0, seed: int = 0) -> DataFrame:
    """Generated: each example draws a cluster and ``card`` labels of it; with chance ``leak`` a label is of another.

    ``n`` is the number of examples, or a table of their ids (ex_id).
    """
    ids = spark.range(n).withColumnRenamed("id", "ex_id") if isinstance(n, int) else n
    draws = ids.select("ex_id", F.explode(F.sequence(F.lit(1), F.lit(card))).alias("k"))
    home = F.floor(unit("home", seed, F.col("ex_id")) * clusters)
    away = F.floor(unit("away", seed, F.col("ex_id"), F.col("k")) * clusters)
    leaks = unit("leak", seed, F.col("ex_id"), F.col("k")) < leak
    c: Column = F.when(leaks, away).otherwise(home).cast("int")
    slot = F.floor(unit("slot", seed, F.col("ex_id"), F.col("k")) * slots).cast("string")
    return draws.select("ex_id", F.concat_ws(":", c.cast("string"), slot).alias("label"), c.alias("cluster")).distinct()


def page_tags(spark: SparkSession, d: str) -> DataFrame:
    """Host-scoped section tags of pages."""
    p = table(spark, d, "pages").select("page_id", F.regexp_extract("url", r"^[a-z]+://([^/]+)", 1).alias("host"), F.regexp_extract("url", r"^[a-z]+://[^/]+/([^/?#]*)", 1).alias("section"))
    return p.select(F.col("page_id").alias("ex_id"), F.concat_ws(":", "host", "section").alias("label"), F.lit(None).cast("int").alias("cluster"))


def chat_tags(spark: SparkSession, d: str) -> DataFrame:
    """Roles that take part in a conversation."""
    c = table(spark, d, "conversations")
    return c.select(F.col("conv_id").alias("ex_id"), F.concat(F.lit("role:"), "role").alias("label"), F.lit(None).cast("int").alias("cluster")).distinct()
