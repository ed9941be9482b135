"""The label graph: co-occurrence, hubs, clusters with a size cap. Edges are (src, dst, w), src < dst."""

from __future__ import annotations

import random
from collections import defaultdict

import pandas as pd
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import draw
from ..sources.store import written

#: Edges that the driver's clusterer takes at most; beyond, ``louvain`` is distributed.
DRIVER_EDGES = 2_000_000


def cooccurrence(y: DataFrame, min_w: int = 1, max_card: int | None = None) -> DataFrame:
    """Pairs come from each example's own sorted array, with no self-join; counts combine before the shuffle.

    ``max_card`` leaves out sets larger than it (their number of pairs is quadratic); default: none.
    """
    sets = y.groupBy("ex_id").agg(F.sort_array(F.collect_set("label_id")).alias("y"))
    if max_card is not None:
        sets = sets.where(F.size("y") <= max_card)
    heads = sets.where(F.size("y") > 1).select("y", F.posexplode("y").alias("i", "src"))
    pairs = heads.select("src", F.explode(F.slice("y", F.col("i") + 2, F.size("y"))).alias("dst"))
    return pairs.groupBy("src", "dst").agg(F.count("*").alias("w")).where(F.col("w") >= min_w)


def both_ways(edges: DataFrame) -> DataFrame:
    return edges.select("src", "dst", "w").unionByName(edges.select(F.col("dst").alias("src"), F.col("src").alias("dst"), "w"))


def degree(edges: DataFrame, labels: DataFrame, weighted: bool = False) -> DataFrame:
    """(label_id, degree, centrality) for all labels; centrality is degree / (L - 1)."""
    d = both_ways(edges).groupBy(F.col("src").alias("label_id")).agg((F.sum("w") if weighted else F.count("*")).alias("degree"))
    n = labels.agg(F.count("*").alias("_l"))
    full = labels.select("label_id", "freq").join(d, "label_id", "left").crossJoin(F.broadcast(n))
    return full.select("label_id", "freq", F.coalesce("degree", F.lit(0)).alias("degree"), F.round(F.coalesce("degree", F.lit(0)) / F.greatest(F.col("_l") - 1, F.lit(1)), 6).alias("centrality"))


def hubs(degrees: DataFrame, h: int, by: str = "degree") -> DataFrame:
    """hubs(label_id, hub_rank): the top h by degree (ties: frequency, id) or by frequency."""
    order = [F.desc("degree"), F.desc("freq"), F.col("label_id")] if by == "degree" else [F.desc("freq"), F.col("label_id")]
    top = degrees.orderBy(*order).limit(h)
    return top.select("label_id", (F.row_number().over(Window.orderBy(*order)) - 1).cast("int").alias("hub_rank"))


def modularity(edges: DataFrame, clusters: DataFrame, resolution: float = 1.0) -> DataFrame:
    """One row (q): share of weight inside clusters less its expectation."""
    c = clusters.select("label_id", "cluster_id")
    inside = edges.join(c.select(F.col("label_id").alias("src"), F.col("cluster_id").alias("cs")), "src").join(c.select(F.col("label_id").alias("dst"), F.col("cluster_id").alias("cd")), "dst")
    m = edges.agg(F.sum("w").alias("m"))
    within = inside.agg(F.coalesce(F.sum(F.when(F.col("cs") == F.col("cd"), F.col("w"))), F.lit(0)).alias("within"))
    strength = both_ways(edges).groupBy("src").agg(F.sum("w").alias("k"))
    squares = strength.join(c.withColumnRenamed("label_id", "src"), "src").groupBy("cluster_id").agg(F.sum("k").alias("kc")).agg(F.sum(F.col("kc").cast("double") * F.col("kc")).alias("sq"))
    return m.crossJoin(within).crossJoin(squares).select(F.round(F.col("within") / F.col("m") - resolution * F.col("sq") / (4.0 * F.col("m") * F.col("m")), 6).alias("q"))


def components(edges: DataFrame, labels: DataFrame) -> DataFrame:
    """clusters(label_id, cluster_id): connected components named by their least label; isolated labels alone.

    Min-label propagation with pointer jumping over written tables.
    """
    pairs = written(both_ways(edges).select("src", "dst"))
    now = written(labels.select("label_id", F.col("label_id").alias("cluster_id")))
    while True:
        near = pairs.join(now.withColumnRenamed("label_id", "dst"), "dst").groupBy(F.col("src").alias("label_id")).agg(F.min("cluster_id").alias("m"))
        low = now.join(near, "label_id", "left").select("label_id", F.least("cluster_id", F.coalesce("m", "cluster_id")).alias("cluster_id"))
        low = written(low)
        jump = low.select(F.col("label_id").alias("cluster_id"), F.col("cluster_id").alias("root"))
        new = written(low.join(jump, "cluster_id").select("label_id", F.col("root").alias("cluster_id")))
        if not new.exceptAll(now).head(1):
            return new
        now = new


def louvain_edges(edges: list[tuple[int, int, float]], nodes: list[int], seed: int = 0, max_levels: int = 20, eps: float = 1e-9) -> dict[int, int]:
    """Modularity clustering of a graph in memory: local moves, then contraction, until no gain."""
    weight: dict[int, dict[int, float]] = {n: {} for n in nodes}
    loops: dict[int, float] = defaultdict(float)
    for a, b, w in edges:
        weight[a][b] = weight[a].get(b, 0) + w
        weight[b][a] = weight[b].get(a, 0) + w
    total = sum(w for _, _, w in edges)
    own = {n: n for n in nodes}  # original node to current node
    rng = random.Random(seed)
    for _ in range(max_levels):
        if not total:
            break
        strength = {n: sum(x.values()) + 2 * loops[n] for n, x in weight.items()}
        home, mass = {n: n for n in weight}, dict(strength)
        order = sorted(weight)
        rng.shuffle(order)
        moved_any = False
        while True:
            moved = False
            for n in order:
                c, k = home[n], strength[n]
                to: dict[int, float] = defaultdict(float)
                for b, w in weight[n].items():
                    to[home[b]] += w
                mass[c] -= k
                best, gain = c, to.get(c, 0.0) - k * mass[c] / (2 * total)
                for d, w in sorted(to.items()):
                    g = w - k * mass[d] / (2 * total)
                    if g > gain + eps:
                        best, gain = d, g
                mass[best] += k
                if best != c:
                    home[n], moved, moved_any = best, True, True
            if not moved:
                break
        if not moved_any:
            break
        joined: dict[int, dict[int, float]] = {c: {} for c in set(home.values())}
        new_loops: dict[int, float] = defaultdict(float)
        for n, x in weight.items():
            new_loops[home[n]] += loops[n]
            for b, w in x.items():
                if home[b] == home[n]:
                    new_loops[home[n]] += w / 2
                else:
                    joined[home[n]][home[b]] = joined[home[n]].get(home[b], 0) + w
        own = {n: home[c] for n, c in own.items()}
        weight, loops = joined, new_loops
    return own


def _local_moves(two: DataFrame, strength: DataFrame, own: DataFrame, edges: DataFrame, m: float, q: float, passes: int | None, seed: int, level: int) -> tuple[DataFrame, float]:
    """Synchronous local moves of one level: per pass, nodes of one hash parity move to the best neighbouring cluster.

    ``own`` (label_id, node) says what the nodes hold. The best assignment (label_id, cluster_id) by modularity and
    its modularity come back; passes end when two in a row gain nothing.
    """
    now = written(strength.select("node", F.col("node").alias("cluster_id")))
    best, stale, t = own.select("label_id", F.col("node").alias("cluster_id")), 0, 0
    while stale < 2 and (passes is None or t < passes):
        home = now.join(strength, "node")
        mass = home.groupBy("cluster_id").agg(F.sum("k").alias("mass"))
        to = two.join(now.select(F.col("node").alias("dst"), F.col("cluster_id").alias("cand")), "dst").groupBy(F.col("src").alias("node"), "cand").agg(F.sum("w").alias("w"))
        stay = home.select("node", F.col("cluster_id").alias("cand"), F.lit(0.0).alias("w"))
        options = to.unionByName(stay).groupBy("node", "cand").agg(F.sum("w").alias("w")).join(home, "node").join(mass.withColumnRenamed("cluster_id", "cand"), "cand")
        gain = F.col("w") - F.col("k") * (F.col("mass") - F.when(F.col("cand") == F.col("cluster_id"), F.col("k")).otherwise(0.0)) / (2 * m)
        pick = options.groupBy("node").agg(F.max(F.struct(F.round(gain, 9).alias("g"), (F.col("cand") == F.col("cluster_id")).cast("int").alias("stays"), (-F.col("cand")).alias("neg"))).alias("x"))
        turn = F.pmod(draw("move", seed + level, F.col("node"), t), F.lit(2)) == 0
        now = written(now.join(pick, "node", "left").select("node", F.when(F.col("x").isNotNull() & turn, -F.col("x.neg")).otherwise(F.col("cluster_id")).cast("int").alias("cluster_id")))
        new = written(own.join(now, "node", "left").select("label_id", F.coalesce("cluster_id", "node").alias("cluster_id")))
        got = modularity(edges, new).first().q
        stale = 0 if got > q + 1e-9 else stale + 1
        if not stale:
            best, q = new, got
        t += 1
    return best, q


def _louvain_distributed(edges: DataFrame, labels: DataFrame, passes: int | None, seed: int) -> DataFrame:
    """Levels of local moves, each on the graph of the last level's clusters, until a level gains nothing; every step is a written table."""
    two = written(both_ways(edges).select("src", "dst", F.col("w").cast("double").alias("w")))
    m = edges.agg(F.sum("w").cast("double").alias("m")).first().m or 0.0
    best = written(labels.select("label_id", F.col("label_id").alias("cluster_id")))
    if not m:
        return best
    strength = written(two.groupBy(F.col("src").alias("node")).agg(F.sum("w").alias("k")))
    q, level = modularity(edges, best).first().q, 0
    while True:
        before, own = q, best.withColumnRenamed("cluster_id", "node")
        best, q = _local_moves(two, strength, own, edges, m, q, passes, seed, level)
        if q <= before + 1e-9:
            return best
        named = written(own.join(best, "label_id").select("node", "cluster_id").distinct())
        ends = named.select(F.col("node").alias("src"), F.col("cluster_id").alias("a")), named.select(F.col("node").alias("dst"), F.col("cluster_id").alias("b"))
        joined = two.join(ends[0], "src").join(ends[1], "dst").where("a <> b")  # what lies inside a cluster stays in its strength
        two = written(joined.groupBy(F.col("a").alias("src"), F.col("b").alias("dst")).agg(F.sum("w").alias("w")))
        strength = written(strength.join(named, "node").groupBy(F.col("cluster_id").alias("node")).agg(F.sum("k").alias("k")))
        level += 1


def louvain(edges: DataFrame, labels: DataFrame, seed: int = 0, engine: str | None = None, passes: int | None = None) -> DataFrame:
    """clusters(label_id, cluster_id) of high modularity; names are the least label of each.

    'driver' gathers the label graph, after a check that it has at most DRIVER_EDGES edges; else 'distributed'.
    Both contract levels until none gains; ``passes`` bounds the passes of a level of the distributed form.
    """
    spark, edges, labels = edges.sparkSession, written(edges), written(labels)
    if engine is None:
        engine = "driver" if edges.limit(DRIVER_EDGES + 1).count() <= DRIVER_EDGES else "distributed"
    if engine == "distributed":
        found = _louvain_distributed(edges, labels, passes, seed)
    else:
        rows = sorted((r.src, r.dst, float(r.w)) for r in edges.collect())
        nodes = sorted(r.label_id for r in labels.select("label_id").collect())
        own = louvain_edges(rows, nodes, seed)
        found = spark.createDataFrame(pd.DataFrame({"label_id": list(own), "cluster_id": list(own.values())}).astype("int32") if own else [], "label_id int, cluster_id int")
    least = found.groupBy("cluster_id").agg(F.min("label_id").alias("name"))
    return found.join(least, "cluster_id").select("label_id", F.col("name").alias("cluster_id"))


def shrink(nodes: list[int], edges: list[tuple[int, int, float]], max_size: int, seed: int = 0) -> list[list[int]]:
    """Parts of a cluster of at most ``max_size`` nodes: clustered again and again; one that will not split is cut in order of degree."""
    todo, out = [(nodes, edges)], []
    while todo:
        ns, es = todo.pop()
        if len(ns) <= max_size:
            out.append(ns)
            continue
        groups = defaultdict(list)
        for n, g in louvain_edges(sorted(es), ns, seed).items():
            groups[g].append(n)
        if len(groups) == 1:
            deg = defaultdict(float)
            for a, b, w in es:
                deg[a] += w
                deg[b] += w
            ranked = sorted(ns, key=lambda n: (-deg[n], n))  # noqa: B023
            out += [ranked[i : i + max_size] for i in range(0, len(ranked), max_size)]
        else:
            for g in groups.values():
                held = set(g)
                todo.append((sorted(g), [e for e in es if e[0] in held and e[1] in held]))
    return out


def louvain_groups(nodes: list[int], edges: list[tuple[int, int, float]], seed: int = 0) -> list[list[int]]:
    groups = defaultdict(list)
    for n, g in louvain_edges(sorted(edges), sorted(nodes), seed).items():
        groups[g].append(n)
    return list(groups.values())


def cut_large(groups: list[list[int]], edges: list[tuple[int, int, float]], max_size: int, seed: int = 0) -> list[list[int]]:
    """Clusters of a graph in memory, none above ``max_size``."""
    out = []
    for g in groups:
        held = set(g)
        out += [g] if len(g) <= max_size else shrink(sorted(g), [e for e in edges if e[0] in held and e[1] in held], max_size, seed)
    return out


def split_large(edges: DataFrame, clusters: DataFrame, max_size: int, seed: int = 0) -> DataFrame:
    """Clusters above ``max_size`` are clustered again on their own edges; one that will not split is cut in order of degree.

    One grouped map per large cluster: its group is its own sub-graph, label-sized.
    """
    c = clusters.select("label_id", "cluster_id")
    sizes = c.groupBy("cluster_id").agg(F.count("*").alias("size"))
    large = sizes.where(F.col("size") > max_size).select("cluster_id")
    inner = edges.join(c.select(F.col("label_id").alias("src"), "cluster_id"), "src").join(c.select(F.col("label_id").alias("dst"), F.col("cluster_id").alias("_d")), "dst").where("cluster_id = _d").select("cluster_id", "src", "dst", F.col("w").cast("double").alias("w"))
    nodes = c.select("cluster_id", F.col("label_id").alias("src"), F.lit(None).cast("int").alias("dst"), F.lit(None).cast("double").alias("w"))

    def cut(pdf: pd.DataFrame) -> pd.DataFrame:
        own = sorted(pdf.loc[pdf.dst.isna(), "src"].astype(int))
        out = shrink(own, [(int(a), int(b), float(w)) for a, b, w in pdf.loc[pdf.dst.notna(), ["src", "dst", "w"]].itertuples(index=False)], max_size, seed)
        return pd.DataFrame([(n, min(g)) for g in out for n in g], columns=["label_id", "cluster_id"]).astype("int32")

    big = nodes.unionByName(inner).join(large, "cluster_id", "left_semi").groupBy("cluster_id").applyInPandas(cut, "label_id int, cluster_id int")
    return c.join(large, "cluster_id", "left_anti").select("label_id", "cluster_id").unionByName(big)


def chunk_large(clusters: DataFrame, degrees: DataFrame, max_size: int) -> DataFrame:
    """The fallback alone: large clusters cut in order of degree; a chunk is named by its first label."""
    w = Window.partitionBy("cluster_id").orderBy(F.desc("degree"), "label_id")
    placed = clusters.select("label_id", "cluster_id").join(degrees.select("label_id", "degree"), "label_id").withColumn("chunk", F.floor((F.row_number().over(w) - 1) / max_size))
    name = F.min("label_id").over(Window.partitionBy("cluster_id", "chunk"))
    return placed.select("label_id", name.alias("cluster_id"))


def merge_plan(sizes: list[tuple[int, int]], max_size: int, how: str) -> dict[int, int]:
    """Cluster to merged cluster, from (cluster, size)."""
    import heapq

    if how == "smallest":
        heap = [(s, c, [c]) for c, s in sizes]
        heapq.heapify(heap)
        while len(heap) > 1:
            a = heapq.heappop(heap)
            b = heapq.heappop(heap)
            if a[0] + b[0] > max_size:
                heapq.heappush(heap, a)
                heapq.heappush(heap, b)
                break
            heapq.heappush(heap, (a[0] + b[0], min(a[1], b[1]), a[2] + b[2]))
        return {c: g[1] for g in heap for c in g[2]}
    bins: list[list] = []
    out = {}
    for c, s in sorted(sizes, key=lambda x: (-x[1], x[0])):
        hit = next((b for b in bins if b[0] + s <= max_size), None)
        if hit is None:
            hit = [0, c]
            bins.append(hit)
        hit[0] += s
        out[c] = hit[1]
    return out


def merge_small(clusters: DataFrame, max_size: int, how: str = "pack") -> DataFrame:
    """Merges clusters while they fit under ``max_size``: 'smallest' two at a time, or 'pack' largest first."""
    sizes = [(r.cluster_id, r["count"]) for r in clusters.groupBy("cluster_id").count().collect()]
    plan = merge_plan(sorted(sizes), max_size, how)
    moved = clusters.sparkSession.createDataFrame(sorted(plan.items()), "cluster_id int, merged int")
    return clusters.join(moved, "cluster_id").select("label_id", F.col("merged").alias("cluster_id"))
