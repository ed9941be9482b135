"""Worked examples, invariants, brute force and edge cases of the codes, decoders, graph, learners and measures."""

import itertools
import math
import random

import numpy as np
import pytest
from pyspark.sql import functions as F

from labelcode.operators import baselines, catalog, codes, decode, features, graph, labelsets, learners, metrics, selection
from labelcode.plans import pipeline, planner
from labelcode.sources import multilabel_text, workloads


def code_of(spark, clusters, slots, k=2):
    rows = [(c * slots + s, c, s) for c in range(clusters) for s in range(slots)]
    return codes.clustered(spark.createDataFrame(rows, "label_id int, cluster_id int, slot int"), k, clusters)


def test_worked_example(spark):
    got = {r.bit: r.labels for r in codes.worked_example(spark).collect()}
    assert got[1] == "1,2,3,4,5" and got[6] == "5,9,12,14,15" and got[7] == "16,17,18,19,20" and got[12] == "20,24,27,29,30"
    assert len(got) == 12 and all(len(v.split(",")) == 5 for v in got.values())


def test_random_code_example():
    """One false label from two clean codes; three wrong labels from one wrong bit."""
    code = {1: {1, 2, 3}, 2: {1, 2, 6}, 3: {2, 3, 4}, 4: {1, 4, 5}, 5: {3, 4, 6}, 6: {2, 5, 6}, 7: {1, 5, 6}, 8: {3, 5, 6}}
    members = lambda bits: {l for l, c in code.items() if c <= bits}
    assert members(code[1] | code[4]) == {1, 3, 4} and members((code[1] | code[4]) - {1}) == {3}


def test_worst_ratio_of_the_worked_example():
    """All one-cluster sets against all bit vectors: wrong labels are at most twice the wrong bits, and 2 is reached."""
    subsets = list(itertools.combinations(range(6), 2))
    label_bits = {(p, r): {r * 6 + o for o in subsets[p]} for p in range(15) for r in range(2)}
    masks = {l: sum(1 << b for b in bits) for l, bits in label_bits.items()}
    cluster = [masks[p, 0] | masks[p, 1] for p in range(15)]
    v = np.arange(4096)
    score = np.stack([np.bitwise_count(v & c) for c in cluster])
    half = {l: np.bitwise_count(v & m) for l, m in masks.items()}
    worst = {}
    for p in range(15):
        for slots in ((0,), (1,), (0, 1)):
            clean = 0
            for r in slots:
                clean |= masks[p, r]
            wrong_bits = np.bitwise_count(v ^ clean)
            loss = np.zeros(4096)
            for c in range(15):
                units = sum(np.abs(2 * (c == p and r in slots) - half[c, r].astype(int)) for r in range(2)) + (2 * len(slots) if c != p else 0)
                loss = np.maximum(loss, np.where((score[c] == score.max(0)) & (score.max(0) > 0), units / 2, 0))
            loss = np.where(score.max(0) == 0, len(slots), loss)
            for b in range(1, 13):
                sel = wrong_bits == b
                if sel.any():
                    worst[b] = max(worst.get(b, 0), float((loss[sel] / b).max()))
    assert worst[1] == 2.0 and worst[2] == 2.0 and all(x <= 2 for x in worst.values())
    assert [round(worst[b], 3) for b in (3, 4, 5, 6)] == [1.333, 1.0, 0.8, 0.667]


@pytest.mark.parametrize("clusters,slots,k", [(1, 3, 2), (2, 1, 1), (10, 4, 2), (7, 2, 3), (4, 3, 3)])
def test_conditions_and_clean_decoding(spark, clusters, slots, k):
    cb = code_of(spark, clusters, slots, k).cache()
    q = codes.least_q(clusters, k)
    assert math.comb(q, k) >= clusters and (q == k or math.comb(q - 1, k) < clusters)
    assert codes.validate(cb, k).count() == 0
    rng = random.Random(clusters)
    y = [(i, c * slots + s) for i in range(30) for c in [rng.randrange(clusters)] for s in rng.sample(range(slots), rng.randint(1, slots))]
    y = spark.createDataFrame(y, "ex_id long, label_id int").distinct().cache()
    p = codes.encode(y, cb, "long").withColumn("p", F.lit(1.0))
    got = decode.clustered(p, cb, k)
    assert {(r.ex_id, r.label_id) for r in got.where("prob = 1").collect()} == {tuple(r) for r in y.collect()}
    assert {(r.ex_id, r.label_id) for r in decode.membership(p, cb).collect()} >= {tuple(r) for r in y.collect()}


def test_forms_of_encoding_and_election_agree(spark, sf, monkeypatch):
    s = catalog.Setting(spark, sf)
    cb, y = s.codebook().cache(), s.y.cache()
    bits = {r.ex_id: r.bits for r in codes.encode(y, cb).collect()}
    assert {r.ex_id: r.bits for r in codes.encode_row(labelsets.packed(y), cb).collect()} == bits
    for most in (codes.ROW_ENTRIES, 3):  # in the row, or by a join where the code is too large for that
        monkeypatch.setattr(codes, "ROW_ENTRIES", most)
        assert {r.ex_id: r.bits for r in codes.encode_row(labelsets.packed(y), cb).collect()} == bits
    words = {}
    for r in codes.encode(y, cb, "words").collect():
        words[r.ex_id] = words.get(r.ex_id, 0) | (r.mask % (1 << 64)) << (64 * r.word)
    assert words == {e: sum(1 << b for b in v) for e, v in bits.items()}
    p = s.flips(0.05).cache()
    one = {tuple(r) for r in decode.elect(p, cb).collect()}
    for most in (codes.ROW_ENTRIES, 3):
        monkeypatch.setattr(decode, "ROW_ENTRIES", most)
        assert one == {tuple(r) for r in planner.choose_decode(p, cb, s.n_bits, s.q).collect()}


def test_sampled_decoding_matches_its_probability(spark):
    cb = code_of(spark, 6, 3).cache()
    p = spark.createDataFrame([(i, b, 1.0) for i in range(1500) for b in (0, 1, 4)], "ex_id long, bit int, p double")
    win = decode.elect(p, cb)
    want = {r.label_id: r.prob for r in decode.labels_in_cluster(p.where("ex_id = 0"), cb, win, 2).collect()}
    n = decode.labels_in_cluster(p, cb, win, 2, "sample").groupBy("label_id").count().collect()
    got = {r.label_id: r["count"] / 1500 for r in n}
    assert all(abs(got.get(l, 0) - x) < 0.05 for l, x in want.items())


def test_bound_holds_on_exclusive_sets(spark):
    raw = workloads.planted(spark, 12, 4, 400)
    dim = labelsets.dictionary(raw).cache()
    y = labelsets.relation(raw, dim).cache()
    raw = raw.cache()
    home = raw.groupBy("label").agg(F.first("cluster").alias("cluster"))
    cl = home.join(dim, "label").select("label_id", F.col("cluster").alias("cluster_id"))
    cb = codes.clustered(codes.slots(cl, dim), 2).cache()
    n_bits = (cb.agg(F.max("bit")).first()[0]) + 1
    clean = codes.encode(y, cb)
    for rate in (0.0, 0.02, 0.1):
        p = decode.flipped(clean, n_bits, rate).cache()
        got = decode.labels_in_cluster(p, cb, decode.elect(p, cb), 2)
        by = metrics.bound_by_example(y, got, codes.encode(y, cb, "long"), p, 2)
        r = metrics.robustness_bound(by, 2).first()
        assert r.violations == 0 and r.wrong_units <= r.bound_units and (rate > 0 or r.wrong_units == 0)


def test_louvain_finds_planted_groups(spark):
    raw = workloads.planted(spark, 6, 5, 1500, card=3, leak=0.02)
    dim = labelsets.dictionary(raw).cache()
    y = labelsets.relation(raw, dim)
    edges = graph.cooccurrence(y).cache()
    truth = {r.label_id: r.label.split(":")[0] for r in dim.collect()}
    for engine in ("driver", "distributed"):
        found = graph.louvain(edges, dim, engine=engine).cache()
        groups = {}
        for r in found.collect():
            groups.setdefault(r.cluster_id, set()).add(truth[r.label_id])
        single = dim.select("label_id", F.col("label_id").alias("cluster_id"))
        assert graph.modularity(edges, found).first().q > graph.modularity(edges, single).first().q + 0.5
        assert found.count() == dim.count() and (engine == "distributed" or all(len(g) == 1 for g in groups.values()))
    cut = graph.split_large(edges, found, 3)
    assert cut.count() == dim.count() and cut.groupBy("cluster_id").count().agg(F.max("count")).first()[0] <= 3
    for how in ("pack", "smallest"):
        merged = graph.merge_small(cut, 10, how)
        assert merged.count() == dim.count() and merged.groupBy("cluster_id").count().agg(F.max("count")).first()[0] <= 10


def test_hub_removal_uncovers_nations(spark, sf):
    f = {(r.hubs): r.uhl for r in catalog.QUERIES["uhl_sweep"](spark, sf).collect()}
    assert f[8] == 0.0 < f[0]


def test_logistic_reaches_the_optimum(spark, monkeypatch):
    rng = np.random.default_rng(0)
    x, w0 = rng.normal(size=(120, 3)), rng.normal(size=(3, 2))
    t = (x @ w0 + rng.normal(size=(120, 2)) > 0).astype(int)
    rows = [(i, [(j, float(v)) for j, v in enumerate(r)], [b for b in range(2) if t[i, b]]) for i, r in enumerate(x)]
    xy = spark.createDataFrame(rows, "ex_id long, features array<struct<i:int,v:double>>, bits array<int>").coalesce(1)
    w = learners.logistic_bits(xy, 3, 3, 0.01).astype(float)
    xb = np.hstack([x, np.ones((120, 1))])
    g = xb.T @ (1 / (1 + np.exp(-xb @ w[:, :2])) - t) / 120
    g[:-1] += 0.01 * w[:-1, :2]
    assert np.abs(g).max() < 1e-5 and w[3, 2] == -30 and not w[:3, 2].any()
    for n in (4, 16):  # the fit is that of the whole data, however it is partitioned
        assert np.abs(learners.logistic_bits(xy.repartition(n), 3, 3, 0.01) - w).max() < 1e-4
    monkeypatch.setattr(learners, "GRAM_DIMS", 0)  # the other bound of the curvature, and bits in blocks
    monkeypatch.setattr(learners, "HELD_WEIGHTS", 4)
    assert np.abs(learners.logistic_bits(xy.repartition(2), 3, 3, 0.01, steps=400) - w).max() < 1e-3
    monkeypatch.undo()
    joined = {(r.ex_id, r.bit): r.z for r in learners.predict_join(xy.select("ex_id", "features"), learners.weights_table(spark, w[:, :2])).collect()}
    assert all(abs(joined[i, b] - (xb @ w)[i, b]) < 1e-6 for i in range(120) for b in range(2))
    regs, per_bit = selection.reg_per_bit(xy, xy, 2, 3, (0.0, 10.0), steps=200)
    assert regs.tolist() == [0.0, 0.0] and per_bit.shape == (4, 2)
    none = xy.limit(0)
    assert (learners.logistic_bits(none, 2, 3)[3] == -30).all()


def test_real_valued_decoders():
    rng = np.random.default_rng(1)
    a = rng.choice([-1.0, 1.0], size=(30, 24)) / np.sqrt(24)
    wide = rng.choice([-1.0, 1.0], size=(30, 400)) / 20
    for _ in range(20):
        on = sorted(rng.choice(30, 2, replace=False).tolist())
        assert sorted(decode.omp_one(wide[on].sum(0), wide, 2)) == on  # nearly orthogonal rows: pursuit recovers the set
        z = a[on].sum(0)
        x = decode.lasso_one(z, a, 0.1, 2000)
        grad = a @ (a.T @ x - z)
        assert np.all(np.abs(grad) <= 0.1 + 1e-5) and np.allclose(grad[np.abs(x) > 1e-6], -0.1 * np.sign(x[np.abs(x) > 1e-6]), atol=1e-4)


def test_svd_code_and_ridge(spark):
    y = spark.createDataFrame([(i, l) for i in range(40) for l in ([0, 1] if i % 2 else [2, 3])], "ex_id long, label_id int")
    for center in (False, True):
        v, mean = baselines.svd_fit(y, 4, 2, 40, center)
        z = baselines.svd_codes(y, v, mean)
        assert {(r.ex_id, r.label_id) for r in decode.label_svd(z, v, mean).collect()} == {tuple(r) for r in y.collect()}
    x = spark.createDataFrame([(i, [(0, float(i % 2))], [float(3 * (i % 2) - 1)]) for i in range(40)], "ex_id long, features array<struct<i:int,v:double>>, z array<double>")
    w = learners.ridge(x, 1, 1, 1e-9)
    assert np.allclose(w.ravel(), [3, -1], atol=1e-4)


def test_estimators_and_model_store(spark, tmp_path):
    rng = random.Random(0)
    rows = []
    for i in range(240):
        c, s = rng.randrange(6), rng.randrange(2)
        rows.append((i, [(c, 1.0), (6 + s, 1.0), (8 + c * 2 + s, 1.0)], [c * 2 + s] + ([c * 2 + 1 - s] if i % 5 == 0 else [])))
    df = spark.createDataFrame(rows, "ex_id long, features array<struct<i:int,v:double>>, labels array<int>").coalesce(1).cache()
    truth = df.select("ex_id", F.explode("labels").alias("label_id"))
    for kind, cls in pipeline.METHODS.items():
        model = cls(dims=20, nBits={"label_svd": 8, "sensing": 16}.get(kind, 10), nLabels=12, k=2, maxCluster=2, steps=25, size=1, reg=1e-6).fit(df)
        got = model.transform(df)
        f1 = metrics.f1(truth, got, spark.range(12).select(F.col("id").cast("int").alias("label_id"))).first().f1
        assert got.columns == ["ex_id", "label_id", "prob"] and f1 > 0.5, (kind, f1)
        model.save_to(spark, str(tmp_path / kind))
        back = pipeline.LabelModel.load_from(spark, str(tmp_path / kind)).transform(df)
        assert {tuple(r) for r in back.collect()} == {tuple(r) for r in got.collect()}


def test_edges(spark):
    none = spark.createDataFrame([], "ex_id long, label string, cluster int")
    dim = labelsets.dictionary(none)
    y = labelsets.relation(none, dim)
    assert dim.count() == 0 and graph.cooccurrence(y).count() == 0 and labelsets.profile(y).first().examples == 0
    twice = spark.createDataFrame([(1, "a", 0), (1, "a", 0), (2, "b", 0)], "ex_id long, label string, cluster int")
    assert labelsets.relation(twice, labelsets.dictionary(twice)).count() == 2
    big = spark.createDataFrame([(1, i) for i in range(30)], "ex_id long, label_id int")
    assert graph.cooccurrence(big).count() == 435 and graph.cooccurrence(big, max_card=29).count() == 0
    assert planner.choose_code(20, 4, 5, 2) == "identity" and planner.choose_code(625, 25, 25, 2) == "clustered"
    assert codes.least_q(0, 2) == 2
    lines = spark.createDataFrame([("1,2 0:0.5 7:-1e-3",), (" 3:1",), ("4",)], "value string")
    got = multilabel_text.parse_lines(lines).collect()
    assert [r.y for r in got] == [[1, 2], [], [4]] and got[0].features[1].v == -0.001 and got[2].features == []
    multilabel_text.register(spark)
    made = spark.read.format("planted_labels").option("rows", 50).load()
    assert made.count() == 50 and made.select("ex_id").distinct().count() == 50
    feats = features.hashed(spark.createDataFrame([(1, "a", 3.0), (1, "b", 4.0)], "ex_id long, word string, v double"), 64).first()
    assert abs(sum(c.v**2 for c in feats.features) - 1) < 1e-9


def test_flips_cover_every_set_and_label(spark, sf):
    s = catalog.Setting(spark, sf)
    sets = [tuple(r.y) for r in labelsets.distinct_sets(s.y).collect()]
    assert len(sets) > 40 and max(map(max, sets)) >= 60
    own = {}
    for r in codes.random_hash(s.dim, 48, catalog.K).select("label_id", "bit").collect():
        own.setdefault(r.label_id, set()).add(r.bit)
    want = {True: [], False: []}
    for y in sets:
        on = set().union(*(own[v] for v in y))
        for flip in range(s.n_bits):
            got = {v for v, b in own.items() if b <= on ^ {flip}}
            want[flip in on].append(catalog.K * len(got ^ set(y)))
    rows = {r.was_on: (r.flips, r.wrong_units, r.worst) for r in catalog.QUERIES["flip_random"](spark, sf).collect()}
    assert rows == {k: (len(v), sum(v), max(v)) for k, v in want.items()}
    clustered = catalog.QUERIES["flip_clustered"](spark, sf).collect()
    assert sum(r.flips for r in clustered) == len(sets) * s.n_bits


def test_learners_see_every_coordinate(spark, sf):
    from labelcode.operators import relational

    rows = spark.read.parquet(f"{sf}/embeddings.parquet").orderBy("vec_id").collect()
    x = np.array([r.embedding for r in rows], np.float64)
    x = np.hstack([np.ones((len(x), 1)), x])  # column 0 is coordinate -1
    assert x.shape[1] == 65
    label = np.array([r.label for r in rows])
    w = np.zeros((2, 65))
    for _ in range(3):
        e = 1 / (1 + np.exp(-x @ w.T)) - np.stack([label % 2, label < 5], 1)
        w -= e.T @ x / len(x) + 0.01 * w * (np.arange(65) > 0)
    got = np.zeros((2, 65))
    for r in catalog.QUERIES["logistic_sql_steps"](spark, sf).collect():
        got[r.bit, r.i + 1] = r.w
    assert np.allclose(got, w, atol=2e-6) and (got[:, 4:] != 0).any()
    fixed = np.zeros((4, 65))
    for r in catalog._fixed_weights(spark, 64).collect():
        fixed[r.bit, r.i + 1] = r.w
    z = {(r.ex_id, r.bit): r.z for r in catalog.QUERIES["predict_bits"](spark, sf).collect()}
    assert (fixed != 0).all() and len(z) == 4 * len(rows)
    assert np.allclose([[z[r.vec_id, b] for b in range(4)] for r in rows], x @ fixed.T, atol=2e-6)
    gram = {(r.i, r.j): r.g for r in catalog.QUERIES["ridge_gram"](spark, sf).collect()}
    turned = np.hstack([x[:, 1:], x[:, :1]])  # the bias comes last
    assert np.allclose([[gram[i, j] for j in range(65)] for i in range(65)], turned.T @ turned, atol=2e-3)
    ss = {r.vec_id: r.ss for r in relational.QUERIES["fn_array"](spark, sf).collect()}
    assert np.allclose([ss[r.vec_id] for r in rows], (x[:, 1:] ** 2).sum(1), atol=1e-4)


def test_relational_queries_cover_whole_tables(spark, sf):
    import collections

    from labelcode.operators import relational

    read = lambda name, *c: [tuple(r) for r in spark.read.parquet(f"{sf}/{name}.parquet").select(*c).collect()]
    run = lambda name: [tuple(r) for r in relational.QUERIES[name](spark, sf).collect()]
    quality = dict(read("labels", "doc_id", "quality"))
    ids = sorted((d for (d,) in read("documents", "doc_id")), key=lambda d: (-quality[d] if quality.get(d) is not None else 1, d))
    assert any(quality.get(d) is None for d in ids)
    assert sorted(run("sort_multi_nulls")) == sorted((d, i + 1) for i, d in enumerate(ids))
    by = collections.defaultdict(collections.Counter)
    for segment, nation in read("customer", "c_mktsegment", "c_nationkey"):
        by[segment][nation % 3] += 1
    assert sorted(run("agg_mode")) == sorted((k, min(v, key=lambda m: (-v[m], m)), sum(v.values())) for k, v in by.items())
    lines = collections.defaultdict(set)
    for order, line in read("lineitem", "l_orderkey", "l_linenumber"):
        lines[order].add(line)
    assert max(lines) >= 200
    assert sorted(run("udtf_pairs")) == sorted((o, a, b, 1) for o, x in lines.items() for a, b in itertools.combinations(sorted(x), 2))
    vec = dict(read("embeddings", "vec_id", "embedding"))
    own = sorted(vec)
    x = np.array([vec[v] for v in own], np.float64)
    want = set()
    for q in (v for v in own if v % 100 == 0):
        s = x @ np.array(vec[q], np.float64)
        want |= {(q, v) for _, v in sorted((-round(float(c), 6), v) for c, v in zip(s, own, strict=True) if v != q)[:5]}
    assert {r[:2] for r in run("vec_cosine_topk")} == want and max(q for q, _ in want) >= 20


def test_distributed_louvain_contracts(spark):
    """On a ring, moves of single nodes end early; only contraction comes near the driver's modularity."""
    n = 60
    edges = spark.createDataFrame([(min(i, (i + 1) % n), max(i, (i + 1) % n), 1) for i in range(n)], "src int, dst int, w long")
    dim = spark.createDataFrame([(i,) for i in range(n)], "label_id int")
    q = {e: graph.modularity(edges, graph.louvain(edges, dim, engine=e)).first().q for e in ("driver", "distributed")}
    print(q)
    assert q["distributed"] > q["driver"] - 0.03


def test_sketches_keep_their_error_bounds(spark, sf):
    from labelcode.operators import relational

    sf = "/root/testdata/sf0.01"
    exact = spark.read.parquet(f"{sf}/events.parquet").groupBy(F.to_date("ts").alias("day")).agg(F.count_distinct("user_id").alias("users"))
    want = {r.day: r.users for r in exact.collect()}
    got = {r.day: r.users for r in relational.QUERIES["approx_distinct"](spark, sf).collect()}
    assert got.keys() == want.keys() and all(abs(got[d] - want[d]) <= max(2, 4 * 0.02 * want[d]) for d in want)
    whole = spark.read.parquet(f"{sf}/events.parquet").select("user_id").distinct().count()
    assert abs(relational.QUERIES["sketch_union"](spark, sf).first().users - whole) <= max(2, 0.06 * whole)


def test_features_of_sliced_batches():
    import pyarrow as pa

    rng = np.random.default_rng(0)
    rows = [[{"i": int(i), "v": float(i) + r} for i in rng.choice(7, rng.integers(0, 4), replace=False)] if r % 11 else None for r in range(50)]
    column = pa.array(rows, pa.list_(pa.struct([("i", pa.int32()), ("v", pa.float64())])))
    want = np.zeros((50, 8), np.float32)
    want[:, 7] = 1
    for r, cells in enumerate(rows):
        for x in cells or ():
            want[r, x["i"]] += x["v"]
    for a, n in ((0, 50), (13, 20), (40, 10)):
        assert np.allclose(learners.dense_rows(*learners.cells_of(column.slice(a, n)), 7), want[a : a + n])
