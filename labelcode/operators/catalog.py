"""Queries for the methods, variants, baselines and measures, each beside an SQL text for another engine.

Unless a name says otherwise they run on the basket workload with part types (150 labels, 25 exclusive clusters,
K = 2), with predictions that are clean codes with bits flipped by hash.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import unit
from ..sources import workloads as wl
from ..sources.store import written
from . import baselines, codes, decode, features, graph, labelsets, learners, metrics, selection

K = 2
RATE = 0.01
Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}

# ---- the workloads in SQL ----

LINES = "lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey"
BAND = "CASE WHEN n_chars < 200 THEN 's' WHEN n_chars < 1000 THEN 'm' WHEN n_chars < 5000 THEN 'l' ELSE 'x' END"
HASH = "('0x' || substr(md5({0}), 1, 8))::BIGINT"
UNIT = "(('0x' || substr(md5({0}), 1, 8))::BIGINT / 4294967296.0)"
KEYWORDS = f"""tf AS (SELECT doc_id, word, count(*) AS tf FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\\p{{L}}{{4,}}')) AS word FROM documents) GROUP BY ALL),
 kept AS (SELECT word, sum(tf) AS total, count(*) AS df FROM tf GROUP BY word ORDER BY total DESC, word LIMIT {{n}}),
 placed AS (SELECT doc_id, word, row_number() OVER (PARTITION BY doc_id ORDER BY round(tf * ln((SELECT count(*) FROM documents) / df), 9) DESC, word) AS place FROM tf JOIN kept USING (word))"""
WORKLOAD_SQL = {
    "w_basket": f"SELECT DISTINCT l_orderkey AS ex_id, c_nationkey || ':' || p_brand AS label, c_nationkey AS cluster FROM {LINES}",
    "w_basket_type": f"SELECT DISTINCT l_orderkey AS ex_id, c_nationkey || ':' || p_type AS label, c_nationkey AS cluster FROM {LINES}",
    "w_basket_hubs": f"""SELECT DISTINCT l_orderkey AS ex_id, c_nationkey || ':' || p_brand AS label, c_nationkey AS cluster FROM {LINES}
        UNION ALL SELECT o_orderkey, unnest(['prio:' || o_orderpriority, 'status:' || o_orderstatus]), NULL FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem)""",
    "w_user_day": "SELECT DISTINCT user_id * 100000 + (ts::DATE - DATE '2024-01-01') AS ex_id, user_id || ':' || event_type AS label, user_id AS cluster FROM events",
    "w_doc_keywords": f"WITH {KEYWORDS.replace("{n}", "300")} SELECT doc_id AS ex_id, word AS label, NULL::INT AS cluster FROM placed WHERE place <= 3",
    "w_doc_topic": f"WITH {KEYWORDS.replace("{n}", "1000")} SELECT doc_id AS ex_id, word AS label, NULL::INT AS cluster FROM placed WHERE place = 1 OR (place = 2 AND {UNIT.format("'second:' || doc_id")} < 0.1)",
    "w_doc_tags": f"SELECT doc_id AS ex_id, unnest([source || ':' || lang, source || ':' || {BAND}]) AS label, regexp_extract(source, '(\\d+)', 1)::INT AS cluster FROM documents",
    "w_doc_tags_hubs": f"""SELECT ex_id, label, CASE WHEN label LIKE 'src%' THEN c END AS cluster FROM (SELECT doc_id AS ex_id,
        unnest([source || ':' || lang, source || ':' || {BAND}, 'lang:' || lang, 'quality:' || quality, 'toxic:' || toxic]) AS label, regexp_extract(source, '(\\d+)', 1)::INT AS c
        FROM documents LEFT JOIN labels USING (doc_id)) WHERE label IS NOT NULL""",
    "w_vectors": "SELECT vec_id AS ex_id, unnest(CASE WHEN embedding[1] > 0 THEN ['class:' || label, 'class:' || label || ':up'] ELSE ['class:' || label] END) AS label, label AS cluster FROM embeddings",
    "w_part_facets": "SELECT DISTINCT p_partkey AS ex_id, unnest([p_brand || ':' || p_type, p_brand || ':' || split_part(p_name, ' ', 1), p_brand || ':' || split_part(p_name, ' ', 2)]) AS label, regexp_extract(p_brand, '(\\d+)', 1)::INT AS cluster FROM part",
    "w_supplier_mix": "SELECT DISTINCT l_orderkey AS ex_id, s_nationkey || ':' || p_type AS label, s_nationkey AS cluster FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN part ON l_partkey = p_partkey",
    "w_page_tags": "SELECT page_id AS ex_id, regexp_extract(url, '^[a-z]+://([^/]+)', 1) || ':' || regexp_extract(url, '^[a-z]+://[^/]+/([^/?#]*)', 1) AS label, NULL::INT AS cluster FROM pages",
    "w_planted": f"""SELECT DISTINCT id AS ex_id, c || ':' || slot AS label, c AS cluster FROM (SELECT id, (CASE WHEN {UNIT.format("'leak:0:' || id || ':' || k")} < 0.05
        THEN floor({UNIT.format("'away:0:' || id || ':' || k")} * 20) ELSE floor({UNIT.format("'home:0:' || id")} * 20) END)::INT AS c, floor({UNIT.format("'slot:0:' || id || ':' || k")} * 6)::INT AS slot FROM (SELECT c_custkey AS id FROM customer), range(1, 3) b(k))""",
    "w_chat_tags": "SELECT DISTINCT conv_id AS ex_id, 'role:' || role AS label, NULL::INT AS cluster FROM conversations",
}
WORKLOADS: dict[str, Query] = {
    "w_basket": lambda s, d: wl.basket(s, d, "brand"), "w_basket_type": lambda s, d: wl.basket(s, d), "w_basket_hubs": lambda s, d: wl.basket(s, d, "brand", True),
    "w_user_day": wl.user_day, "w_doc_keywords": wl.doc_keywords, "w_doc_topic": wl.doc_topic, "w_doc_tags": wl.doc_tags, "w_doc_tags_hubs": lambda s, d: wl.doc_tags(s, d, True),
    "w_planted": lambda s, d: wl.planted(s, 20, 6, wl.table(s, d, "customer").select(F.col("c_custkey").alias("ex_id")), 2, 0.05),
    "w_vectors": wl.vectors, "w_part_facets": wl.part_facets, "w_supplier_mix": wl.supplier_mix, "w_page_tags": wl.page_tags, "w_chat_tags": wl.chat_tags,
}
QUERIES |= WORKLOADS
SQL |= WORKLOAD_SQL


class Setting:
    """A workload with its dictionary, relation, natural clusters and cluster-keyed code, made when first asked for.

    What several steps read (the relation, label-sized tables, encoded and flipped bits) is written once. Small
    label-sized tables are read back as they are; the relation stays a table in the shared folder.
    """

    def __init__(self, spark: SparkSession, d: str, workload: str = "w_basket_type"):
        self.spark, self.d, self.workload = spark, d, workload
        self._held: dict = {}

    def _once(self, key, make):
        if key not in self._held:
            self._held[key] = make()
        return self._held[key]

    @property
    def raw(self) -> DataFrame:
        return self._once("raw", lambda: written(WORKLOADS[self.workload](self.spark, self.d)))

    @property
    def dim(self) -> DataFrame:
        return self._once("dim", lambda: written(labelsets.dictionary(self.raw)))

    @property
    def y(self) -> DataFrame:
        return self._once("y", lambda: written(labelsets.relation(self.raw, self.dim)))

    def count(self, what: str) -> int:
        make = {"examples": lambda: self.y.select("ex_id").distinct(), "labels": lambda: self.dim, "clusters": lambda: self.clusters.select("cluster_id").distinct(), "slots": lambda: self.slotted.select("slot").distinct()}[what]
        return self._once(("count", what), lambda: make().count())

    @property
    def clusters(self) -> DataFrame:
        return self._once("clusters", lambda: written(labelsets.natural_clusters(self.raw, self.dim)))

    @property
    def slotted(self) -> DataFrame:
        return self._once("slotted", lambda: written(codes.slots(self.clusters, self.dim)))

    @property
    def q(self) -> int:
        return codes.least_q(self.count("clusters"), K)

    @property
    def n_bits(self) -> int:
        return self.count("slots") * self.q

    def codebook(self, **kw) -> DataFrame:
        return self._once(("codebook", *sorted(kw.items())), lambda: written(codes.clustered(self.slotted, K, self.count("clusters"), **kw)))

    def encoded(self) -> DataFrame:
        return self._once("encoded", lambda: written(codes.encode(self.y, self.codebook())))

    def flips(self, rate: float = RATE, codebook: DataFrame | None = None, n_bits: int | None = None) -> DataFrame:
        if codebook is None and n_bits is None:
            return self._once(("flips", rate), lambda: written(decode.flipped(self.encoded(), self.n_bits, rate)))
        return decode.flipped(codes.encode(self.y, self.codebook() if codebook is None else codebook), n_bits or self.n_bits, rate)


def chain(workload: str = "w_basket_type") -> str:
    """The same setting as a chain of common table expressions."""
    flip = UNIT.format("'flip:0:' || x.ex_id || ':' || t.bit")
    return f"""WITH y_raw AS ({WORKLOAD_SQL[workload]}),
 dim AS (SELECT (row_number() OVER (ORDER BY freq DESC, label) - 1)::INT AS label_id, label, freq FROM (SELECT label, count(*) AS freq FROM y_raw GROUP BY label)),
 y AS (SELECT DISTINCT ex_id, label_id FROM y_raw JOIN dim USING (label)),
 exs AS (SELECT DISTINCT ex_id FROM y), n_ex AS (SELECT count(*) AS n FROM exs), n_lab AS (SELECT count(*) AS l FROM dim),
 lc AS (SELECT DISTINCT label_id, cluster AS cluster_id FROM y_raw JOIN dim USING (label) WHERE cluster IS NOT NULL),
 slots AS (SELECT label_id, cluster_id, (row_number() OVER (PARTITION BY cluster_id ORDER BY freq DESC, label_id) - 1)::INT AS slot FROM lc JOIN dim USING (label_id)),
 shape AS (SELECT count(DISTINCT cluster_id) AS p, max(slot) + 1 AS r, count(*) AS l FROM slots),
 qq AS (SELECT min(q) AS q FROM range(2, 400) t(q), shape WHERE q * (q - 1) // 2 >= p),
 subs AS (SELECT row_number() OVER (ORDER BY a, b) - 1 AS rank, a, b FROM qq, range(0, 400) v(a), range(0, 400) w(b) WHERE a < b AND b < q),
 subk AS (SELECT rank, 0 AS k, a AS off FROM subs UNION ALL SELECT rank, 1, b FROM subs),
 ranks AS (SELECT cluster_id, row_number() OVER (ORDER BY cluster_id) - 1 AS rank FROM (SELECT DISTINCT cluster_id FROM slots)),
 cb AS (SELECT label_id, cluster_id, slot, k, (slot * q + off)::INT AS bit FROM slots JOIN ranks USING (cluster_id) JOIN subk USING (rank) CROSS JOIN qq),
 nb AS (SELECT (r * q)::INT AS b FROM shape, qq),
 e AS (SELECT DISTINCT ex_id, bit FROM y JOIN cb USING (label_id)),
 pb AS (SELECT x.ex_id, t.bit::INT AS bit FROM exs x CROSS JOIN nb CROSS JOIN range(0, 4000) t(bit) LEFT JOIN e ON e.ex_id = x.ex_id AND e.bit = t.bit WHERE t.bit < nb.b AND ((e.bit IS NOT NULL) <> ({flip} < {RATE}))),
 reps AS (SELECT DISTINCT bit, cluster_id FROM cb),
 sc AS (SELECT ex_id, cluster_id, count(*) AS s FROM pb JOIN reps USING (bit) GROUP BY ALL),
 el AS (SELECT ex_id, cluster_id, s FROM (SELECT *, row_number() OVER (PARTITION BY ex_id ORDER BY s DESC, cluster_id) AS rn FROM sc) WHERE rn = 1),
 yh AS (SELECT el.ex_id, cb.label_id, count(*) AS sp FROM el JOIN cb USING (cluster_id) JOIN pb ON pb.ex_id = el.ex_id AND pb.bit = cb.bit GROUP BY ALL),
 cmp AS (SELECT coalesce(y.ex_id, yh.ex_id) AS ex_id, coalesce(y.label_id, yh.label_id) AS label_id, (y.ex_id IS NOT NULL)::INT AS truth, coalesce(sp, 0) / 2.0 AS prob FROM y FULL JOIN yh ON y.ex_id = yh.ex_id AND y.label_id = yh.label_id),
 pl AS (SELECT label_id, sum(truth * prob) AS tp, sum((1 - truth) * prob) AS fp, sum(truth * (1 - prob)) AS fn FROM cmp GROUP BY label_id),
 wb AS (SELECT ex_id, count(*) FILTER (a IS NULL OR z IS NULL) AS wrong FROM (SELECT coalesce(e.ex_id, pb.ex_id) AS ex_id, e.bit AS a, pb.bit AS z FROM e FULL JOIN pb ON e.ex_id = pb.ex_id AND e.bit = pb.bit) GROUP BY ex_id),
 edges AS (SELECT a.label_id AS src, b.label_id AS dst, count(*) AS w FROM y a JOIN y b ON a.ex_id = b.ex_id AND a.label_id < b.label_id GROUP BY ALL),
 both_ways AS (SELECT src, dst, w FROM edges UNION ALL SELECT dst, src, w FROM edges),
 deg AS (SELECT dim.label_id, freq, coalesce(d, 0) AS degree, round(coalesce(d, 0) / greatest(l - 1, 1), 6) AS centrality FROM dim CROSS JOIN n_lab LEFT JOIN (SELECT src, count(*) AS d FROM both_ways GROUP BY src) ON src = dim.label_id)
 """


def query(name: str, sql: str | None = None, workload: str | None = "w_basket_type"):
    """Registers a function of a Setting (or of spark and the folder if ``workload`` is None)."""

    def wrap(f):
        QUERIES[name] = f if workload is None else lambda spark, d: f(Setting(spark, d, workload))
        if sql is not None:
            SQL[name] = sql if workload is None else chain(workload) + sql
        return f

    return wrap


# ---- label sets and codes ----

query("label_dictionary", "SELECT label_id, label, freq FROM dim")(lambda s: labelsets.dictionary(WORKLOADS[s.workload](s.spark, s.d)))
query("top_labels", "SELECT ex_id, label_id FROM y WHERE label_id IN (SELECT label_id FROM y GROUP BY label_id ORDER BY count(*) DESC, label_id LIMIT 40)")(lambda s: labelsets.keep_top(s.y, 40))
query("leaf_labels", "SELECT ex_id, label_id FROM y WHERE label_id % 10 <> 0")(lambda s: labelsets.keep_leaves(s.y, s.dim.where("label_id % 10 = 0")))
query("labelset_profile", """SELECT count(*) AS examples, (SELECT count(DISTINCT label_id) FROM y) AS labels, max(c) AS largest, round(sum(c) / count(*), 6) AS mean_size,
 round(count(*) FILTER (c >= 2) / count(*), 6) AS share_several FROM (SELECT ex_id, count(*) AS c FROM y GROUP BY ex_id)""")(lambda s: labelsets.profile(s.y))
query("distinct_sets", "SELECT y::VARCHAR AS y, count(*) AS n FROM (SELECT ex_id, list(label_id ORDER BY label_id) AS y FROM y GROUP BY ex_id) GROUP BY y")(
    lambda s: labelsets.distinct_sets(s.y).select(F.concat(F.lit("["), F.concat_ws(", ", F.col("y").cast("array<string>")), F.lit("]")).alias("y"), "n"))
query("code_identity", "SELECT label_id, label_id AS cluster_id, 0 AS slot, 0 AS k, label_id AS bit FROM dim")(lambda s: codes.identity(s.dim))
_RANDOM = "rc AS (SELECT label_id, -1 AS cluster_id, 0 AS slot, k::INT AS k, (" + HASH.format("'bit:0:' || label || ':' || k") + " % 48)::INT AS bit FROM dim, range(0, {k}) t(k))"
query("code_random", ", " + _RANDOM.format(k=3) + " SELECT * FROM rc")(lambda s: codes.random_hash(s.dim, 48, 3))
query("code_random_distinct", f""", draws AS (SELECT label_id, ({HASH.format("'bit:0:' || label || ':' || j")} % 48)::INT AS bit, min(j) AS j FROM dim, range(0, 49) t(j) GROUP BY ALL)
 SELECT label_id, -1 AS cluster_id, 0 AS slot, (rn - 1)::INT AS k, bit FROM (SELECT *, row_number() OVER (PARTITION BY label_id ORDER BY j) AS rn FROM draws) WHERE rn <= 3""")(lambda s: codes.random_hash(s.dim, 48, 3, distinct=True))
query("slots", "SELECT label_id, cluster_id, slot FROM slots")(lambda s: s.slotted)
query("slots_by", f"""SELECT label_id, cluster_id, (row_number() OVER (PARTITION BY cluster_id ORDER BY label_id) - 1)::INT AS by_id,
 (row_number() OVER (PARTITION BY cluster_id ORDER BY {HASH.format("'slot:0:' || label")}, label_id) - 1)::INT AS by_hash FROM lc JOIN dim USING (label_id)""")(
    lambda s: codes.slots(s.clusters, s.dim, "id").withColumnRenamed("slot", "by_id").join(codes.slots(s.clusters, s.dim, "hash").withColumnRenamed("slot", "by_hash"), ["label_id", "cluster_id"]))
query("slots_affinity", """, kinds AS (SELECT label_id, split_part(label, ':', 2) AS kind FROM dim)
 SELECT label_id, cluster_id, (row_number() OVER (PARTITION BY cluster_id ORDER BY kind, label_id) - 1)::INT AS slot FROM lc JOIN kinds USING (label_id)""")(
    lambda s: codes.affinity_slots(s.clusters, s.dim.select("label_id", F.substring_index("label", ":", -1).alias("kind"))))
query("code_plan", "SELECT p::INT AS p, r::INT AS r, 2 AS k, q::INT AS q, (r * q)::INT AS b, (r * q * (q - 1) // 2)::BIGINT AS capacity FROM shape, qq")(lambda s: codes.plan(s.spark, s.count("clusters"), s.count("slots"), K))
query("code_clustered", "SELECT label_id, cluster_id, slot, k, bit FROM cb")(lambda s: s.codebook())
query("code_clustered_permuted", f""", perm AS (SELECT rank AS subset, slot, row_number() OVER (PARTITION BY slot ORDER BY {HASH.format("'perm:5:' || slot || ':' || rank")}, rank) - 1 AS rank FROM (SELECT DISTINCT rank FROM subs), (SELECT DISTINCT slot FROM slots))
 SELECT label_id, cluster_id, s.slot, k, (s.slot * q + off)::INT AS bit FROM slots s JOIN ranks USING (cluster_id) JOIN perm ON perm.slot = s.slot AND perm.rank = ranks.rank JOIN subk ON subk.rank = perm.subset CROSS JOIN qq""")(lambda s: s.codebook(permute_seed=5))
query("code_clustered_spread", """, sp AS (SELECT row_number() OVER (ORDER BY a % 2, b - a, a, b) - 1 AS rank, a, b FROM subs), spk AS (SELECT rank, 0 AS k, a AS off FROM sp UNION ALL SELECT rank, 1, b FROM sp)
 SELECT label_id, cluster_id, slot, k, (slot * q + off)::INT AS bit FROM slots JOIN ranks USING (cluster_id) JOIN spk USING (rank) CROSS JOIN qq""")(lambda s: s.codebook(spread=True))
query("code_conditions", """, x AS (SELECT a.label_id AS a, b.label_id AS b, a.cluster_id = b.cluster_id AS same, count(*) AS shared FROM rx a JOIN rx b ON a.bit = b.bit AND a.label_id < b.label_id GROUP BY ALL)
 SELECT CASE WHEN same THEN 'inside' ELSE 'across' END AS kind, a, b, shared FROM x WHERE (same AND shared >= 1) OR (NOT same AND shared >= 2)""".replace(", x AS", ", rx AS (SELECT DISTINCT label_id, label_id % 25 AS cluster_id, bit FROM rc), x AS", 1).replace(", rx AS", ", " + _RANDOM.format(k=2) + ", rx AS", 1))(
    lambda s: codes.validate(codes.random_hash(s.dim, 48, 2).withColumn("cluster_id", F.col("label_id") % 25), K))
query("code_conditions_clustered", "SELECT 'inside' AS kind, 0 AS a, 0 AS b, 0 AS shared WHERE false")(lambda s: codes.validate(s.codebook(), K))
query("compression", """SELECT p, r, l, q, r * q AS b, round(r * q / l, 6) AS ratio, round(sqrt(2.0 / p), 6) AS ideal, round(q / p, 6) AS q_over_p, q * (q - 1) // 2 - p AS slack, round(l / (p * r), 6) AS balance FROM shape, qq""")(
    lambda s: codes.compression(s.codebook(), K))
query("figure2_codebook", "SELECT bit + 1 AS bit, string_agg((label_id + 1)::VARCHAR, ',' ORDER BY label_id) AS labels FROM cb GROUP BY bit")(lambda s: codes.inverted(s.codebook()))
query("fp_theory", """SELECT b::INT AS b, k::INT AS k, c::INT AS c, round(pow(1 - pow(1 - 1.0 / b, k * c), k), 9) AS rate, round(b / c * ln(2), 6) AS best_k, round(pow(0.5, b / c * ln(2)), 9) AS bound
 FROM (SELECT unnest([48, 96, 200]) AS b), (SELECT unnest([1, 2, 3, 4]) AS k), (SELECT DISTINCT count(*)::INT AS c FROM y GROUP BY ex_id)""")(
    lambda s: codes.theory(s.spark, [48, 96, 200], [1, 2, 3, 4], s.y.groupBy("ex_id").agg(F.count("*").cast("int").alias("c")).select("c").distinct()))
_AS_TEXT = lambda c: F.concat(F.lit("["), F.concat_ws(", ", F.col(c).cast("array<string>")), F.lit("]")).alias(c)
query("encode_bits", "SELECT ex_id, list(bit ORDER BY bit)::VARCHAR AS bits FROM e GROUP BY ex_id")(lambda s: codes.encode(s.y, s.codebook()).select("ex_id", _AS_TEXT("bits")))
query("encode_row", "SELECT ex_id, list(bit ORDER BY bit)::VARCHAR AS bits FROM e GROUP BY ex_id")(lambda s: codes.encode_row(labelsets.packed(s.y), s.codebook()).select("ex_id", _AS_TEXT("bits")))
query("encode_words", "SELECT ex_id, (bit // 64)::INT AS word, bit_or(1::BIGINT << (bit % 64)) AS mask FROM e GROUP BY ALL")(lambda s: codes.encode(s.y, s.codebook(), "words"))
query("encode_bitmap", "SELECT ex_id, count(*) AS n_bits FROM e GROUP BY ex_id")(lambda s: codes.encode(s.y, s.codebook(), "bitmap").select("ex_id", F.bitmap_count("bitmap").alias("n_bits")))
query("membership", ", m AS (SELECT bit FROM cb WHERE label_id = 3) SELECT ex_id, (SELECT count(*) FROM m) = count(m.bit) AS member FROM e LEFT JOIN m USING (bit) GROUP BY ex_id")(lambda s: decode.contains(codes.encode(s.y, s.codebook()), s.codebook(), 3))

# ---- the random code and its false positives ----

_REN = ", " + _RANDOM.format(k=3) + """, rcd AS (SELECT DISTINCT label_id, bit FROM rc), re AS (SELECT DISTINCT ex_id, bit FROM y JOIN rcd USING (label_id)), need AS (SELECT label_id, count(*) AS need FROM rcd GROUP BY label_id),
 rh AS (SELECT ex_id, label_id FROM (SELECT ex_id, label_id, count(*) AS got FROM re JOIN rcd USING (bit) GROUP BY ALL) JOIN need USING (label_id) WHERE got = need) """


def _random_clean(s: Setting) -> DataFrame:
    cb = codes.random_hash(s.dim, 48, 3)
    return decode.membership(codes.encode(s.y, cb, "long"), cb)


query("decode_membership", _REN + "SELECT ex_id, label_id, 1.0::DOUBLE AS prob FROM rh")(_random_clean)
query("fp_audit", _REN + "SELECT (SELECT count(*) FROM (SELECT ex_id, label_id FROM rh EXCEPT SELECT ex_id, label_id FROM y)) AS fp, (SELECT count(*) FROM (SELECT ex_id, label_id FROM y EXCEPT SELECT ex_id, label_id FROM rh)) AS fn")(
    lambda s: metrics.false_positives(s.y, _random_clean(s)))
query("fp_rate_by_card", _REN + """, card AS (SELECT ex_id, count(*) AS card FROM y GROUP BY ex_id), fps AS (SELECT ex_id, count(*) AS fp FROM (SELECT ex_id, label_id FROM rh EXCEPT SELECT ex_id, label_id FROM y) GROUP BY ex_id)
 SELECT card, count(*) AS n, coalesce(sum(fp), 0)::BIGINT AS fp, round(coalesce(sum(fp), 0) / (count(*) * (l - card)), 9) AS rate FROM card LEFT JOIN fps USING (ex_id) CROSS JOIN n_lab GROUP BY card, l""")(
    lambda s: metrics.fp_rate_by_card(s.y, _random_clean(s), s.count("labels")))
query("fp_prunable", _REN + """, several AS (SELECT ex_id FROM rh GROUP BY ex_id HAVING count(*) > 1)
 SELECT ex_id, label_id FROM rh a WHERE ex_id IN (SELECT ex_id FROM several) AND NOT EXISTS (SELECT 1 FROM rh b JOIN both_ways g ON g.src = a.label_id AND g.dst = b.label_id WHERE b.ex_id = a.ex_id)""")(
    lambda s: decode.prune_by_cooccurrence(_random_clean(s), graph.cooccurrence(s.y)))
query("choose_k", ", grid AS (SELECT unnest([1, 2, 3, 4, 5, 6, 7, 8, 9, 10]) AS k), rc AS (SELECT g.k AS cfg, label_id, (" + HASH.format("'bit:0:' || label || ':' || t.j") + f""" % 48)::INT AS bit FROM dim, grid g, range(0, 10) t(j) WHERE t.j < g.k),
 rcd AS (SELECT DISTINCT cfg, label_id, bit FROM rc), re AS (SELECT DISTINCT cfg, ex_id, bit FROM y JOIN rcd USING (label_id)),
 rp AS (SELECT g.k AS cfg, x.ex_id, t.bit FROM exs x CROSS JOIN grid g CROSS JOIN range(0, 48) t(bit) LEFT JOIN re ON re.cfg = g.k AND re.ex_id = x.ex_id AND re.bit = t.bit WHERE (re.bit IS NOT NULL) <> ({UNIT.format("'flip:0:' || x.ex_id || ':' || t.bit")} < 0.01)),
 need AS (SELECT cfg, label_id, count(*) AS need FROM rcd GROUP BY ALL), rh AS (SELECT cfg, ex_id, label_id FROM (SELECT rp.cfg, ex_id, label_id, count(*) AS got FROM rp JOIN rcd ON rcd.cfg = rp.cfg AND rcd.bit = rp.bit GROUP BY ALL) JOIN need USING (cfg, label_id) WHERE got = need),
 c AS (SELECT cfg, ex_id, label_id FROM rh UNION ALL SELECT k, ex_id, label_id FROM y, grid), one AS (SELECT cfg, ex_id, label_id FROM c GROUP BY ALL HAVING count(*) = 1)
 SELECT k, count(one.cfg) AS wrong, round(100.0 * count(one.cfg) / (n * l), 6) AS hl FROM grid LEFT JOIN one ON cfg = k CROSS JOIN n_ex CROSS JOIN n_lab GROUP BY k, n, l""")(
    lambda s: selection.choose_k(s.y, s.dim, 48, list(range(1, 11)), RATE, s.count("examples"), s.count("labels")))

# ---- the label graph ----

query("cooccurrence", "SELECT src, dst, w FROM edges")(lambda s: graph.cooccurrence(s.y))
query("degree_centrality", "SELECT label_id, freq, degree, centrality FROM deg", "w_basket_hubs")(lambda s: graph.degree(graph.cooccurrence(s.y), s.dim))
query("degree_weighted", "SELECT dim.label_id, freq, coalesce(d, 0)::BIGINT AS degree, round(coalesce(d, 0)::DOUBLE / greatest(l - 1, 1), 6) AS centrality FROM dim CROSS JOIN n_lab LEFT JOIN (SELECT src, sum(w) AS d FROM both_ways GROUP BY src) ON src = dim.label_id")(
    lambda s: graph.degree(graph.cooccurrence(s.y), s.dim, weighted=True))
query("hubs", "SELECT label_id, (row_number() OVER (ORDER BY degree DESC, freq DESC, label_id) - 1)::INT AS hub_rank FROM deg ORDER BY hub_rank LIMIT 8", "w_basket_hubs")(lambda s: graph.hubs(graph.degree(graph.cooccurrence(s.y), s.dim), 8))
query("hubs_by_frequency", "SELECT label_id, label_id AS hub_rank FROM dim WHERE label_id < 8", "w_basket_hubs")(lambda s: graph.hubs(graph.degree(graph.cooccurrence(s.y), s.dim), 8, "freq"))
query("hub_split", ", h AS (SELECT label_id FROM deg ORDER BY degree DESC, freq DESC, label_id LIMIT 8) SELECT (SELECT count(*) FROM y WHERE label_id IN (SELECT label_id FROM h)) AS hub_rows, (SELECT count(*) FROM y WHERE label_id NOT IN (SELECT label_id FROM h)) AS other_rows", "w_basket_hubs")(
    lambda s: (lambda hub, rest: hub.agg(F.count("*").alias("hub_rows")).crossJoin(rest.agg(F.count("*").alias("other_rows"))))(*labelsets.split_hubs(s.y, graph.hubs(graph.degree(graph.cooccurrence(s.y), s.dim), 8))))
query("hub_overlap", ", h AS (SELECT label_id FROM deg ORDER BY degree DESC, freq DESC, label_id LIMIT 8) SELECT 8::BIGINT AS h, count(*) FILTER (label_id < 8) AS among, round(count(*) FILTER (label_id < 8) / 8, 6) AS share FROM h", "w_basket_hubs")(
    lambda s: metrics.hub_overlap(graph.hubs(graph.degree(graph.cooccurrence(s.y), s.dim), 8)))
query("label_tail", "SELECT label_id, freq, round(sum(freq) OVER (ORDER BY label_id) / sum(freq) OVER (), 6) AS share FROM dim")(lambda s: metrics.tail(s.dim))
query("modularity", """, m AS (SELECT sum(w)::DOUBLE AS m FROM edges), ins AS (SELECT coalesce(sum(w), 0)::DOUBLE AS within FROM edges JOIN lc a ON a.label_id = src JOIN lc b ON b.label_id = dst WHERE a.cluster_id = b.cluster_id),
 sq AS (SELECT sum(kc * kc)::DOUBLE AS sq FROM (SELECT cluster_id, sum(w)::DOUBLE AS kc FROM both_ways JOIN lc ON label_id = src GROUP BY cluster_id)) SELECT round(within / m - sq / (4 * m * m), 6) AS q FROM m, ins, sq""")(lambda s: graph.modularity(graph.cooccurrence(s.y), s.clusters))
_COMPONENTS = """, h AS (SELECT label_id FROM deg ORDER BY degree DESC, freq DESC, label_id LIMIT 8), inner_e AS (SELECT src, dst FROM both_ways WHERE src NOT IN (SELECT label_id FROM h) AND dst NOT IN (SELECT label_id FROM h)),
 named AS (SELECT label_id, min(c) AS cluster_id FROM (SELECT dim.label_id, dst AS c FROM dim JOIN inner_e ON src = dim.label_id UNION ALL SELECT label_id, label_id FROM dim) GROUP BY label_id)"""


def _components(s: Setting) -> DataFrame:
    edges = graph.cooccurrence(s.y)
    hub = graph.hubs(graph.degree(edges, s.dim), 8).select("label_id")
    rest = s.dim.join(hub, "label_id", "left_anti")
    inner = edges.join(hub.withColumnRenamed("label_id", "src"), "src", "left_anti").join(hub.withColumnRenamed("label_id", "dst"), "dst", "left_anti")
    return graph.components(inner, rest)


query("components", ", h AS (SELECT label_id FROM deg ORDER BY degree DESC, freq DESC, label_id LIMIT 8) SELECT label_id, min(label_id) OVER (PARTITION BY cluster_id) AS cluster_id FROM lc WHERE label_id NOT IN (SELECT label_id FROM h)", "w_basket_hubs")(_components)
query("louvain", None, "w_basket_hubs")(lambda s: (lambda c: c[0].select("label_id", "cluster_id"))(selection.cluster_labels(s.y, s.dim, 8, 1000, merge="smallest")))
query("louvain_distributed", None)(lambda s: graph.louvain(graph.cooccurrence(s.y), s.dim, engine="distributed"))
query("split_large", None, "w_doc_keywords")(lambda s: graph.split_large(*(lambda e: (e, graph.louvain(e, s.dim), 30))(graph.cooccurrence(s.y))))
query("split_large_chunks", """, placed AS (SELECT label_id, cluster_id, (row_number() OVER (PARTITION BY cluster_id ORDER BY degree DESC, label_id) - 1) // 4 AS chunk FROM lc JOIN deg USING (label_id))
 SELECT label_id, min(label_id) OVER (PARTITION BY cluster_id, chunk) AS cluster_id FROM placed""")(lambda s: graph.chunk_large(s.clusters, graph.degree(graph.cooccurrence(s.y), s.dim), 4))
# the natural clusters have one size, so that packing is counting
query("merge_small", """, sz AS (SELECT cluster_id, count(*) AS c FROM lc GROUP BY ALL), g AS (SELECT cluster_id, (row_number() OVER (ORDER BY c DESC, cluster_id) - 1) // (20 // c) AS g FROM sz)
 SELECT label_id, (min(cluster_id) OVER (PARTITION BY g))::INT AS cluster_id FROM lc JOIN g USING (cluster_id)""")(lambda s: graph.merge_small(s.clusters, 20, "pack"))
query("merge_small_pairs", """, r AS (SELECT cluster_id, row_number() OVER (ORDER BY cluster_id) - 1 AS r, count(*) OVER () AS n FROM (SELECT DISTINCT cluster_id FROM lc)),
 g AS (SELECT cluster_id, CASE WHEN n % 2 = 1 AND r = n - 1 THEN 0 ELSE r // 2 END AS g FROM r) SELECT label_id, (min(cluster_id) OVER (PARTITION BY g))::INT AS cluster_id FROM lc JOIN g USING (cluster_id)""")(lambda s: graph.merge_small(s.clusters, 20, "smallest"))
query("exclusivity", "SELECT count(*) AS n, count(*) FILTER (c >= 2) AS several, round(count(*) FILTER (c >= 2) / count(*), 6) AS rate FROM (SELECT ex_id, count(DISTINCT cluster_id) AS c FROM y JOIN lc USING (label_id) GROUP BY ex_id)")(lambda s: metrics.exclusivity(s.y, s.clusters))
query("exclusivity_broken", "SELECT n, several, round(several / n, 6) AS rate FROM (SELECT count(*) AS n, count(*) FILTER (c >= 2) AS several FROM (SELECT l_orderkey, count(DISTINCT s_nationkey) AS c FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY l_orderkey))", None)(
    lambda spark, d: metrics.exclusivity(*(lambda y: (y.select("ex_id", F.col("cluster").alias("label_id")).distinct(), y.select(F.col("cluster").alias("label_id"), F.col("cluster").alias("cluster_id")).distinct()))(wl.supplier_mix(spark, d))))

# ---- cluster-keyed decoding ----

query("cluster_scores", "SELECT ex_id, cluster_id, s FROM sc")(lambda s: decode.cluster_scores(s.flips(), s.codebook()).select("ex_id", "cluster_id", "s"))
query("elect_cluster", "SELECT ex_id, cluster_id, s FROM el")(lambda s: decode.elect(s.flips(), s.codebook()))
query("elect_first", "SELECT count(*) AS n, count(DISTINCT cluster_id) AS used, sum(s)::BIGINT AS score FROM el")(lambda s: decode.elect(s.flips(), s.codebook()).agg(F.count("*").alias("n"), F.count_distinct("cluster_id").alias("used"), F.sum("s").alias("score")))
_POST = UNIT.format("'post:0:' || pb.ex_id || ':' || pb.bit")
query("elect_posterior", f""", ps AS (SELECT ex_id, cluster_id, count(*) AS s, sum(0.5 + {_POST} / 2) AS sp FROM pb JOIN reps USING (bit) GROUP BY ALL)
 SELECT ex_id, cluster_id, s FROM (SELECT *, row_number() OVER (PARTITION BY ex_id ORDER BY s DESC, round(sp, 9) DESC, cluster_id) AS rn FROM ps) WHERE rn = 1""")(
    lambda s: decode.elect(s.flips().withColumn("p", 0.5 + unit("post", 0, F.col("ex_id"), F.col("bit")) / 2), s.codebook(), "posterior"))
query("elect_hash", f"SELECT ex_id, cluster_id, s FROM (SELECT *, row_number() OVER (PARTITION BY ex_id ORDER BY s DESC, {HASH.format("'tie:0:' || ex_id || ':' || cluster_id")}, cluster_id) AS rn FROM sc) WHERE rn = 1")(lambda s: decode.elect(s.flips(), s.codebook(), "hash"))
query("elect_counters", "SELECT ex_id, cluster_id, s FROM el")(lambda s: decode.elect_counters(s.flips().groupBy("ex_id").agg(F.collect_list("bit").alias("bits")), s.codebook(), s.n_bits, s.q))


def _decoded(s: Setting, mode: str = "expected", p: DataFrame | None = None) -> DataFrame:
    p = s.flips() if p is None else p
    return decode.labels_in_cluster(p, s.codebook(), decode.elect(p, s.codebook()), K, mode)


query("decode_clustered_expected", "SELECT ex_id, label_id, sp, sp / 2 AS prob FROM yh")(_decoded)
query("decode_clustered_sample", f"SELECT ex_id, label_id, sp, 1.0::DOUBLE AS prob FROM yh WHERE {UNIT.format("'draw:0:' || ex_id || ':' || label_id")} < sp / 2")(lambda s: _decoded(s, "sample"))
query("decode_clustered_strict", "SELECT ex_id, label_id, sp, 1.0::DOUBLE AS prob FROM yh WHERE sp = 2")(lambda s: _decoded(s, "threshold"))


def _full(s: Setting) -> DataFrame:
    hub = graph.hubs(graph.degree(graph.cooccurrence(s.y), s.dim), 8)
    cb = s.codebook()  # only labels with a natural cluster are in it; hubs have none
    bits = hub.select((F.lit(s.n_bits) + F.col("hub_rank")).cast("int").alias("bit"), "label_id")
    on = s.y.join(bits, "label_id").select("ex_id", "bit").unionByName(codes.encode(s.y, cb, "long")).withColumn("p", F.lit(1.0))
    return decode.clustered(on, cb, K, bits)


query("decode_full", "SELECT ex_id, label_id, 1.0::DOUBLE AS prob FROM y", "w_basket_hubs")(lambda s: _full(s).where("prob = 1"))
query("hamming_labels", "SELECT round(sum(abs(truth - prob)), 6) AS wrong, round(100 * sum(abs(truth - prob)) / (n * l), 6) AS hl FROM cmp, n_ex, n_lab GROUP BY n, l")(lambda s: metrics.hamming_labels(s.y, _decoded(s), s.count("examples"), s.count("labels")))
query("hamming_bits", "SELECT sum(wrong)::BIGINT AS wrong, round(100.0 * sum(wrong) / (n * b), 6) AS hb FROM wb, n_ex, nb GROUP BY n, b")(lambda s: metrics.hamming_bits(codes.encode(s.y, s.codebook(), "long"), s.flips(), s.count("examples"), s.n_bits))
query("f1_micro", "SELECT round(2 * sum(tp) / (2 * sum(tp) + sum(fp) + sum(fn)), 6) AS f1 FROM pl")(lambda s: metrics.f1(s.y, _decoded(s), s.dim))
query("f1_macro", "SELECT round(avg(CASE WHEN 2 * tp + fp + fn > 0 THEN 2 * tp / (2 * tp + fp + fn) ELSE 0 END), 6) AS f1 FROM dim LEFT JOIN pl USING (label_id)")(lambda s: metrics.f1(s.y, _decoded(s), s.dim, "macro"))
query("per_label", "SELECT label_id, round(CASE WHEN tp + fp > 0 THEN tp / (tp + fp) ELSE 0 END, 6) AS precision, round(CASE WHEN tp + fn > 0 THEN tp / (tp + fn) ELSE 0 END, 6) AS recall, round(tp + fp, 6) AS predicted FROM pl")(lambda s: metrics.precision_recall(s.y, _decoded(s)))
query("subset_loss", "SELECT count(DISTINCT ex_id) AS bad, round(count(DISTINCT ex_id) / n, 6) AS loss FROM n_ex, cmp WHERE truth <> prob GROUP BY n")(lambda s: metrics.subset_loss(s.y, _decoded(s), s.count("examples")))
_BOUND = """, wl AS (SELECT ex_id, sum(abs(2 * truth - 2 * prob))::BIGINT AS u FROM cmp GROUP BY ex_id), bx AS (SELECT coalesce(wl.ex_id, wb.ex_id) AS ex_id, coalesce(u, 0) AS wrong_units, coalesce(wrong, 0) AS wrong_bits FROM wl FULL JOIN wb ON wl.ex_id = wb.ex_id) """


def _bound(s: Setting) -> DataFrame:
    return metrics.bound_by_example(s.y, _decoded(s), codes.encode(s.y, s.codebook(), "long"), s.flips(), K)


query("bound_check", _BOUND + "SELECT sum(wrong_units)::BIGINT AS wrong_units, (4 * sum(wrong_bits))::BIGINT AS bound_units, count(*) FILTER (wrong_units > 4 * wrong_bits) AS violations FROM bx")(lambda s: metrics.robustness_bound(_bound(s), K))
query("bound_cases", _BOUND + """, truth AS (SELECT ex_id, min(cluster_id) AS cluster_id FROM y JOIN lc USING (label_id) GROUP BY ex_id)
 SELECT CASE WHEN el.cluster_id IS NULL THEN 'none' WHEN el.cluster_id = truth.cluster_id THEN 'right' ELSE 'wrong' END AS "case", count(*) AS n, sum(wrong_units)::BIGINT AS wrong_units, sum(wrong_bits)::BIGINT AS wrong_bits
 FROM bx JOIN truth USING (ex_id) LEFT JOIN el USING (ex_id) GROUP BY 1""")(lambda s: metrics.bound_cases(_bound(s), decode.elect(s.flips(), s.codebook()), metrics.cluster_of_example(s.y, s.clusters)))
_CLEAN = ", scc AS (SELECT ex_id, cluster_id, count(*) AS s FROM e JOIN reps USING (bit) GROUP BY ALL), elc AS (SELECT ex_id, cluster_id FROM (SELECT *, row_number() OVER (PARTITION BY ex_id ORDER BY s DESC, cluster_id) AS rn FROM scc) WHERE rn = 1), yc AS (SELECT elc.ex_id, cb.label_id, count(*) AS sp FROM elc JOIN cb USING (cluster_id) JOIN e ON e.ex_id = elc.ex_id AND e.bit = cb.bit GROUP BY ALL) "
for _name, _w in (("uhl", "w_basket_type"), ("uhl_broken", "w_supplier_mix"), ("uhl_tags", "w_doc_tags")):
    query(_name, _CLEAN + "SELECT sum(u)::BIGINT AS wrong_units, round(100.0 * sum(u) / 2 / (n * l), 6) AS uhl FROM (SELECT abs(coalesce(2 * (y.ex_id IS NOT NULL)::INT, 0) - coalesce(sp, 0)) AS u FROM y FULL JOIN yc ON y.ex_id = yc.ex_id AND y.label_id = yc.label_id), n_ex, n_lab GROUP BY n, l", _w)(
        lambda s: selection.unrecoverable(s.y, s.codebook(), K, None, s.count("examples"), s.count("labels")))
query("uhl_sweep", None, "w_basket_hubs")(lambda s: selection.sweep_uhl(s.y, s.dim, [25], [0, 4, 8, 16], K, natural=s.clusters))
query("uhl_sweep_keywords", None, "w_doc_keywords")(lambda s: selection.sweep_uhl(s.y, s.dim, [10, 30], [0, 50]))


def _flip_one(s: Setting, codebook: DataFrame, n_bits: int, how: str) -> DataFrame:
    """Every distinct label set, every bit flipped alone: wrong labels in units of 1 / K, by kind of flip. Too large for SQL; tests have it by brute force."""
    sets = written(labelsets.distinct_sets(s.y).select(F.monotonically_increasing_id().alias("set_id"), "y"))
    return _flipped(sets, codebook, n_bits, how)


def _flipped(sets: DataFrame, codebook: DataFrame, n_bits: int, how: str) -> DataFrame:
    grid = sets.select("set_id", "y", F.explode(F.sequence(F.lit(0), F.lit(n_bits - 1))).alias("flip")).select((F.col("set_id") * max(10000, n_bits) + F.col("flip")).cast("long").alias("ex_id"), "y", "flip")
    y = grid.select("ex_id", F.explode("y").alias("label_id"))
    bits = codes.encode(y, codebook).join(grid.select("ex_id", "flip"), "ex_id")
    was_on = F.array_contains("bits", F.col("flip"))
    p = bits.select("ex_id", F.explode(F.when(was_on, F.array_except("bits", F.array("flip"))).otherwise(F.array_union("bits", F.array("flip")))).alias("bit")).withColumn("p", F.lit(1.0))
    if how == "random":
        got = decode.membership(p, codebook).select("ex_id", "label_id", F.lit(K).alias("sp"))
    else:
        got = decode.labels_in_cluster(p, codebook, decode.elect(p, codebook), K)
    wrong = y.withColumn("t", F.lit(K)).join(got.select("ex_id", "label_id", "sp"), ["ex_id", "label_id"], "full").groupBy("ex_id").agg(F.sum(F.abs(F.coalesce("t", F.lit(0)) - F.coalesce("sp", F.lit(0)))).alias("u"))
    return wrong.join(bits.select("ex_id", was_on.alias("was_on")), "ex_id").groupBy("was_on").agg(F.count("*").alias("flips"), F.sum("u").cast("long").alias("wrong_units"), F.max("u").cast("long").alias("worst"))


query("flip_clustered")(lambda s: _flip_one(s, s.codebook(), s.n_bits, "clustered"))
query("flip_random")(lambda s: _flip_one(s, codes.random_hash(s.dim, 48, K), s.n_bits, "random"))

# ---- learners and baselines ----

_TFIDF = f"""WITH tf AS (SELECT doc_id AS ex_id, word, count(*) AS tf FROM (SELECT doc_id, unnest(regexp_extract_all(lower(text), '\\p{{L}}{{4,}}')) AS word FROM documents) GROUP BY ALL), df AS (SELECT word, count(*) AS df FROM tf GROUP BY word),
 w AS (SELECT ex_id, word, tf * ln((SELECT count(*) FROM documents) / df) AS w FROM tf JOIN df USING (word)), nn AS (SELECT ex_id, sqrt(sum(w * w)) AS norm FROM w GROUP BY ex_id)
 SELECT ex_id, word, round(CASE WHEN norm > 0 THEN w / norm ELSE 0 END, 6) AS v FROM w JOIN nn USING (ex_id)"""
query("tfidf_unit", _TFIDF, None)(lambda spark, d: features.tfidf(wl.tokens(spark, d).withColumnRenamed("doc_id", "ex_id"), wl.table(spark, d, "documents").count()).select("ex_id", "word", (F.round("v", 6) + 0.0).alias("v")))


def _dims(spark: SparkSession, d: str) -> int:
    return wl.table(spark, d, "embeddings").agg(F.coalesce(F.max(F.size("embedding")), F.lit(0))).first()[0]


def _vector_cells(spark: SparkSession, d: str) -> tuple[DataFrame, DataFrame, int]:
    """Cells of all coordinates and the bias (-1), targets of two bits, number of vectors."""
    v = wl.table(spark, d, "embeddings")
    cells = v.select(F.col("vec_id").alias("ex_id"), F.posexplode("embedding").alias("i", "v")).select("ex_id", "i", F.col("v").cast("double").alias("v"))
    cells = cells.unionByName(v.select(F.col("vec_id").alias("ex_id"), F.lit(-1).alias("i"), F.lit(1.0).alias("v")))
    t = v.select(F.col("vec_id").alias("ex_id"), F.explode(F.array(F.lit(0), F.lit(1))).alias("bit"), "label").select("ex_id", "bit", F.when(F.col("bit") == 0, F.col("label") % 2).otherwise((F.col("label") < 5).cast("int")).alias("t"))
    return cells, t, v.count()


def _logistic_steps(spark: SparkSession, d: str) -> DataFrame:
    (cells, t, n), dims = _vector_cells(spark, d), _dims(spark, d)
    w = spark.createDataFrame([(b, i, 0.0) for b in range(2) for i in range(-1, dims)], "bit int, i int, w double")
    for _ in range(3):
        w = learners.gradient_step(cells, t, w, n, 0.01, 1.0)
    return w.select("bit", "i", F.round("w", 6).alias("w"))


_STEPS = """WITH cells AS (SELECT vec_id AS ex_id, i::INT AS i, embedding[i + 1]::DOUBLE AS v FROM embeddings, range(0, 64) t(i) UNION ALL SELECT vec_id, -1, 1.0 FROM embeddings),
 tg AS (SELECT vec_id AS ex_id, 0 AS bit, label % 2 AS t FROM embeddings UNION ALL SELECT vec_id, 1, (label < 5)::INT FROM embeddings), nn AS (SELECT count(*) AS n FROM embeddings), w0 AS (SELECT b::INT AS bit, i::INT AS i, 0.0::DOUBLE AS w FROM range(0, 2) a(b), range(-1, 64) c(i))"""
for _k in range(3):
    _STEPS += f""", z{_k} AS (SELECT ex_id, bit, sum(v * w) AS z FROM cells JOIN w{_k} USING (i) GROUP BY ALL), e{_k} AS (SELECT ex_id, bit, 1 / (1 + exp(-z)) - t AS e FROM tg JOIN z{_k} USING (ex_id, bit)),
 g{_k} AS (SELECT bit, i, sum(e * v) / n AS g FROM e{_k} JOIN cells USING (ex_id) CROSS JOIN nn GROUP BY bit, i, n), w{_k + 1} AS (SELECT bit, i, w - 1.0 * (coalesce(g, 0) + CASE WHEN i >= 0 THEN 0.01 * w ELSE 0 END) AS w FROM w{_k} LEFT JOIN g{_k} USING (bit, i))"""
query("logistic_sql_steps", _STEPS + " SELECT bit, i, round(w, 6) AS w FROM w3", None)(_logistic_steps)


def _fixed_weights(spark: SparkSession, dims: int) -> DataFrame:
    return spark.range(4 * (dims + 1)).select((F.col("id") % 4).cast("int").alias("bit"), (F.floor(F.col("id") / 4) - 1).cast("int").alias("i")).withColumn("w", 2 * unit("w", F.col("bit"), F.col("i")) - 1)


query("predict_bits", f"""WITH w AS (SELECT b::INT AS bit, i::INT AS i, 2 * {UNIT.format("'w:' || b || ':' || i")} - 1 AS w FROM range(0, 4) a(b), range(-1, 64) c(i)), cells AS (SELECT vec_id AS ex_id, i::INT AS i, embedding[i + 1]::DOUBLE AS v FROM embeddings, range(0, 64) t(i) UNION ALL SELECT vec_id, -1, 1.0 FROM embeddings)
 SELECT ex_id, bit, round(sum(v * w), 6) AS z FROM cells JOIN w USING (i) GROUP BY ALL""", None)(
    lambda spark, d: learners.predict_join(features.dense(wl.table(spark, d, "embeddings"), "vec_id", "embedding"), _fixed_weights(spark, _dims(spark, d))).select("ex_id", "bit", F.round("z", 6).alias("z")))


def _rates(s: Setting) -> DataFrame:
    return baselines.ptp_pfp(s.y, decode.membership(s.flips(0.02, codes.identity(s.dim), s.count("labels")), codes.identity(s.dim)), s.dim, s.count("examples"))


_RATES = f""", ip AS (SELECT x.ex_id, d.label_id, y.ex_id IS NOT NULL AS truth FROM exs x CROSS JOIN dim d LEFT JOIN y ON y.ex_id = x.ex_id AND y.label_id = d.label_id WHERE (y.ex_id IS NOT NULL) <> ({UNIT.format("'flip:0:' || x.ex_id || ':' || d.label_id")} < 0.02)),
 rates AS (SELECT label_id, round(coalesce(count(*) FILTER (truth), 0) / n, 9) AS ptp, round(coalesce(count(*) FILTER (truth = false), 0) / n, 9) AS pfp FROM dim LEFT JOIN ip USING (label_id) CROSS JOIN n_ex GROUP BY label_id, n) """
query("ptp_pfp", _RATES + "SELECT label_id, ptp, pfp FROM rates")(_rates)
_RANK = "ORDER BY CASE WHEN ptp = 0 AND pfp = 0 THEN -1 WHEN pfp = 0 THEN 'inf'::DOUBLE ELSE ptp / pfp END DESC, ptp DESC, label_id"
query("prune_rank", _RATES + f"SELECT label_id, (row_number() OVER ({_RANK}))::INT AS place FROM rates QUALIFY place <= 50")(lambda s: baselines.prune_rank(_rates(s), 50))
query("prune_threshold", _RATES + "SELECT label_id FROM rates WHERE ptp >= pfp")(lambda s: baselines.prune_threshold(_rates(s)))
_PROJ = ", pr AS (SELECT label_id, j::INT AS j, CASE WHEN " + HASH.format("'proj:0:' || label || ':' || j") + " % 2 = 0 THEN 1.0 ELSE -1.0 END / sqrt(12.0) AS a FROM dim, range(0, 12) t(j)), se AS (SELECT ex_id, j, sum(a) AS v FROM y JOIN pr USING (label_id) GROUP BY ALL) "
query("sensing_encode", _PROJ + "SELECT ex_id, j, round(v, 6) + 0.0 AS v FROM se")(lambda s: baselines.sensing_encode(s.y, baselines.projection(s.dim, 12)).select("ex_id", "j", (F.round("v", 6) + 0.0).alias("v")))
query("decode_correlation", _PROJ + ", co AS (SELECT ex_id, label_id, round(sum(v * a), 6) + 0.0 AS score FROM se JOIN pr USING (j) GROUP BY ALL) SELECT ex_id, label_id, (row_number() OVER (PARTITION BY ex_id ORDER BY score DESC, label_id))::INT AS place, score FROM co QUALIFY place <= 5")(
    lambda s: decode.correlation(baselines.sensing_encode(s.y, baselines.projection(s.dim, 12)), baselines.projection(s.dim, 12), 5))


def _ranked(s: Setting) -> DataFrame:
    return decode.correlation(baselines.sensing_encode(s.y, baselines.projection(s.dim, 12)), baselines.projection(s.dim, 12), 30)


query("choose_size", _PROJ + """, co AS (SELECT ex_id, label_id, row_number() OVER (PARTITION BY ex_id ORDER BY round(sum(v * a), 6) DESC, label_id) AS place FROM se JOIN pr USING (j) GROUP BY ex_id, label_id), gr AS (SELECT s::INT AS s FROM range(1, 31) t(s)),
 h AS (SELECT s, count(*) FILTER (y.ex_id IS NULL) AS fp, count(*) FILTER (y.ex_id IS NOT NULL) AS tp FROM gr JOIN co ON place <= s LEFT JOIN y ON y.ex_id = co.ex_id AND y.label_id = co.label_id GROUP BY s) SELECT s, fp + (SELECT count(*) FROM y) - tp AS wrong, round(100.0 * (fp + (SELECT count(*) FROM y) - tp) / (n * l), 6) AS hl FROM h, n_ex, n_lab""")(
    lambda s: selection.choose_size(_ranked(s), s.y, list(range(1, 31)), s.count("examples"), s.count("labels")))
query("label_gram", "SELECT a.label_id AS src, b.label_id AS dst, count(*) AS w FROM y a JOIN y b ON a.ex_id = b.ex_id AND a.label_id <= b.label_id GROUP BY ALL")(lambda s: baselines.label_gram(s.y))


def _sensed(s: Setting, width: int = 48) -> tuple[DataFrame, "object"]:
    proj = baselines.projection(s.dim, width)
    return baselines.packed_codes(baselines.sensing_encode(s.y, proj), width), baselines.projection_matrix(proj, s.count("labels"), width)


query("decode_omp")(lambda s: decode.omp(*_sensed(s), 5))
query("decode_lasso", None, "w_vectors")(lambda s: decode.lasso(*_sensed(s, 16)))
query("label_svd", None)(lambda s: (lambda v, m: decode.label_svd(baselines.svd_codes(s.y, v, m), v, m))(*baselines.svd_fit(s.y, s.count("labels"), 48, s.count("examples"))))
query("ridge_gram", """WITH x AS (SELECT vec_id, i, embedding[i + 1]::DOUBLE AS v FROM embeddings, range(0, 64) t(i) UNION ALL SELECT vec_id, 64, 1.0 FROM embeddings) SELECT a.i::INT AS i, b.i::INT AS j, round(sum(a.v * b.v), 3) AS g FROM x a JOIN x b USING (vec_id) GROUP BY a.i, b.i""", None)(
    lambda spark, d: _gram_table(spark, d))


def _gram_table(spark: SparkSession, d: str) -> DataFrame:
    dims, x = _dims(spark, d), features.dense(wl.table(spark, d, "embeddings"), "vec_id", "embedding")
    a, _ = learners.gram(x.withColumn("z", F.array(F.lit(1.0))), dims, 1)
    return spark.createDataFrame([(i, j, float(a[i, j])) for i in range(dims + 1) for j in range(dims + 1)], "i int, j int, g double").select("i", "j", F.round("g", 3).alias("g"))


# ---- splits, repeats, significance, cost ----

query("splits", f"""SELECT repeat, ex_id, CASE WHEN u < .5 THEN 'train' WHEN u < .75 THEN 'valid' ELSE 'test' END AS split FROM (SELECT r::INT AS repeat, doc_id AS ex_id, {UNIT.format("'split:' || r || ':' || doc_id")} AS u FROM documents, range(0, 10) t(r))""", None)(
    lambda spark, d: selection.splits(wl.table(spark, d, "documents").select(F.col("doc_id").alias("ex_id"))))


def _reports(s: Setting) -> DataFrame:
    """Loss of strict and expected decoding on ten splits of the flipped codes."""
    sp = selection.splits(s.y.select("ex_id").distinct()).where("split = 'test'").select("repeat", "ex_id")
    strict = _decoded(s, "threshold").select("ex_id", "label_id", "prob")
    out = []
    for name, yh in (("expected", _decoded(s).select("ex_id", "label_id", "prob")), ("strict", strict)):
        c = metrics.compared(s.y, yh).groupBy("ex_id").agg(F.sum(F.abs(F.col("truth") - F.col("prob"))).alias("w"))
        g = sp.join(c, "ex_id", "left").groupBy("repeat").agg((100 * F.coalesce(F.sum("w"), F.lit(0.0)) / (F.count("*") * s.count("labels"))).alias("hl"))
        out.append(g.select(F.lit(name).alias("method"), F.lit(s.n_bits).alias("b"), "repeat", "hl"))
    return out[0].unionByName(out[1])


_REPORT = f""", sp AS (SELECT r AS repeat, ex_id FROM exs, range(0, 10) t(r) WHERE {UNIT.format("'split:' || r || ':' || ex_id")} >= .75), ce AS (SELECT ex_id, sum(abs(truth - prob)) AS we, sum(abs(truth - floor(prob))) AS ws FROM cmp GROUP BY ex_id),
 rep AS (SELECT repeat, 100 * coalesce(sum(we), 0) / (count(*) * l) AS e, 100 * coalesce(sum(ws), 0) / (count(*) * l) AS s FROM sp LEFT JOIN ce USING (ex_id) CROSS JOIN n_lab GROUP BY repeat, l) """
query("repeat_summary", _REPORT + "SELECT method, b, round(avg(hl), 6) AS hl, round(stddev_samp(hl), 6) AS hl_sd, count(*) AS repeats FROM (SELECT 'expected' AS method, e AS hl FROM rep UNION ALL SELECT 'strict', s FROM rep), nb GROUP BY method, b")(lambda s: metrics.repeat_summary(_reports(s)))


def _significance(s: Setting) -> DataFrame:
    r = selection.written(_reports(s))
    a, b = (r.where(F.col("method") == m).select("repeat", F.col("hl").alias(m)) for m in ("expected", "strict"))
    return metrics.sign_flip_test(s.spark, selection.written(a.join(b, "repeat").select(F.col("repeat").alias("i"), (F.col("expected") - F.col("strict")).alias("d"))))


query("significance", _REPORT + ", sg AS (SELECT v, sum(CASE WHEN (v >> repeat) & 1 = 1 THEN e - s ELSE s - e END) AS t FROM rep, range(0, 1024) q(v) GROUP BY v) SELECT round(avg((abs(t) >= abs((SELECT sum(e - s) FROM rep)) - 1e-9)::INT), 6) AS p FROM sg")(_significance)


def _losses_by_size(s: Setting) -> DataFrame:
    """(corpus, method, b, hl) of one bit per label, the random code (K) at three sizes and the clustered code, all with flipped bits."""
    n, l = s.count("examples"), s.count("labels")
    sizes = sorted({s.n_bits, max(l // 2, 1), l})
    coded = {f"per_label:{l}": codes.identity(s.dim).select("label_id", "bit"), f"clustered_code:{s.n_bits}": s.codebook().select("label_id", "cluster_id", "bit")}
    coded |= {f"random_code:{b}": codes.random_hash(s.dim, b, K).select("label_id", "bit") for b in sizes}
    got = selection.flipped_losses(s.y, coded, [RATE], l, max(sizes), K)
    named = got.where(~(F.col("method").startswith("clustered") & F.col("strict"))).withColumn("_m", F.split("method", ":"))
    wrong = F.col("units") / F.when(F.col("_m")[0] == "clustered_code", K).otherwise(1)
    return named.select(F.lit("vectors").alias("corpus"), F.col("_m")[0].alias("method"), F.col("_m")[1].cast("int").alias("b"), (100.0 * wrong / (n * l)).alias("hl"))


query("relative_gap", f""", sizes AS (SELECT DISTINCT unnest([b, greatest(l // 2, 1), l])::INT AS b FROM nb, n_lab), rcd AS (SELECT DISTINCT b, label_id, ({HASH.format("'bit:0:' || label || ':' || k")} % b)::INT AS bit FROM dim, sizes, range(0, {K}) t(k)),
 fl AS (SELECT ex_id, bit, ({UNIT.format("'flip:0:' || ex_id || ':' || bit")} < {RATE}) AS flip FROM exs, range(0, (SELECT max(b) FROM sizes)) t(bit)),
 re AS (SELECT DISTINCT b, ex_id, bit FROM y JOIN rcd USING (label_id)), rp AS (SELECT s.b, fl.ex_id, fl.bit FROM fl JOIN sizes s ON fl.bit < s.b LEFT JOIN re ON re.b = s.b AND re.ex_id = fl.ex_id AND re.bit = fl.bit WHERE (re.bit IS NOT NULL) <> flip),
 need AS (SELECT b, label_id, count(*) AS need FROM rcd GROUP BY ALL), rh AS (SELECT b, ex_id, label_id FROM (SELECT b, ex_id, label_id, count(*) AS got FROM rp JOIN rcd USING (b, bit) GROUP BY ALL) JOIN need USING (b, label_id) WHERE got = need),
 odd AS (SELECT b, ex_id, label_id FROM (SELECT b, ex_id, label_id FROM rh UNION ALL SELECT b, ex_id, label_id FROM y, sizes) GROUP BY ALL HAVING count(*) = 1),
 found AS (SELECT 'per_label' AS method, l::INT AS b, (SELECT count(*) FROM fl WHERE flip AND bit < l)::DOUBLE AS wrong FROM n_lab UNION ALL SELECT 'random_code', s.b, count(odd.b)::DOUBLE FROM sizes s LEFT JOIN odd USING (b) GROUP BY s.b
 UNION ALL SELECT 'clustered_code', nb.b, (SELECT sum(abs(truth - prob)) FROM cmp)::DOUBLE FROM nb), r AS (SELECT 'vectors' AS corpus, method, b, 100.0::DOUBLE * wrong / (n * l) AS hl FROM found, n_ex, n_lab)
 SELECT r.corpus, r.method, r.b, round(100 * (r.hl / nullif(a.hl, 0) - 1), 4) AS to_per_label, round(100 * (r.hl / nullif(c.hl, 0) - 1), 4) AS to_random
 FROM r JOIN r a ON a.corpus = r.corpus AND a.method = 'per_label' LEFT JOIN r c ON c.corpus = r.corpus AND c.b = r.b AND c.method = 'random_code'""", "w_vectors")(lambda s: metrics.relative_gap(selection.written(_losses_by_size(s))))
query("cost_model", "SELECT b, round(b / l, 6) AS ratio, round(b * 12.35 / 60, 4) AS train_min, round(b * 3.18 / 60, 4) AS test_min FROM (SELECT DISTINCT unnest([l // 4, l // 2, b, l])::INT AS b, l FROM n_lab, nb)")(
    lambda s: metrics.cost_model(s.spark, s.count("labels"), sorted({s.count("labels") // 4, s.count("labels") // 2, s.n_bits, s.count("labels")}), 12.35, 3.18))


def flagship(spark: SparkSession, d: str) -> DataFrame:
    """Per nation: examples, expected wrong labels and twice the wrong bits of the clustered code with 1 % flipped bits."""
    s = Setting(spark, d)
    by = _bound(s).join(metrics.cluster_of_example(s.y, s.clusters), "ex_id")
    return by.groupBy("cluster_id").agg(F.count("*").alias("examples"), F.round(F.sum("wrong_units") / K, 6).alias("wrong_labels"), (2 * F.sum("wrong_bits")).cast("long").alias("bound"))


query("flagship", _BOUND + ", truth AS (SELECT ex_id, min(cluster_id) AS cluster_id FROM y JOIN lc USING (label_id) GROUP BY ex_id) SELECT cluster_id, count(*) AS examples, round(sum(wrong_units) / 2, 6) AS wrong_labels, (2 * sum(wrong_bits))::BIGINT AS bound FROM bx JOIN truth USING (ex_id) GROUP BY cluster_id")(lambda s: flagship(s.spark, s.d))
