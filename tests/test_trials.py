"""The matrices of the comparisons against the engine's operators, and the behaviour that the comparisons show."""

import itertools

import numpy as np
import pandas as pd
from pyspark.sql import functions as F

from labelcode.operators import baselines, catalog, codes, decode, graph, labelsets, selection
from labelcode.plans import trials
from labelcode.sources.store import written


def keywords(spark, sf):
    raw = written(catalog.WORKLOADS["w_doc_keywords"](spark, sf))
    dim = written(labelsets.dictionary(raw))
    y = written(labelsets.relation(raw, dim))
    rows = sorted((r.ex_id, r.y) for r in labelsets.packed(y).collect())
    labels = [r.label for r in dim.orderBy("label_id").collect()]
    return dim, y, trials.Data("k", np.array([i for i, _ in rows]), np.zeros((len(rows), 1)), False, [np.array(s) for _, s in rows], labels)


def as_matrix(rows, n, m):
    out = np.zeros((n, m), np.float32)
    for r in rows:
        out[r[0], r[1]] = 1
    return out


def test_codes_and_splits_are_those_of_the_operators(spark, sf):
    dim, y, data = keywords(spark, sf)
    n = len(data.labels)
    got = trials.random_code(data.labels, 40, 3)
    assert (got == as_matrix(codes.random_hash(dim, 40, 3).select("label_id", "bit").collect(), n, 40)).all()
    a = np.zeros((n, 12))
    for r in baselines.projection(dim, 12).collect():
        a[r.label_id, r.j] = r.a
    assert np.allclose(trials.projection(data.labels, 12), a)
    ids = spark.createDataFrame([(int(i),) for i in data.ids], "ex_id long")
    want = {(r.repeat, r.ex_id): r.split for r in selection.splits(ids, 3).collect()}
    for r in range(3):
        for part, rows in trials.split_of(data.ids, r).items():
            assert all(want[r, int(data.ids[k])] == part for k in rows)


def test_clusters_code_loss_and_decoding_are_those_of_the_operators(spark, sf):
    dim, y, data = keywords(spark, sf)
    n = len(data.labels)
    for cap, hubs in ((30, 0), (20, 10)):
        clusters, hub = selection.cluster_labels(y, dim, hubs, cap)
        slotted = written(codes.slots(clusters, dim))
        cb = written(codes.clustered(slotted, 2))
        c = trials.cluster_code(trials.Clustering.of(data.sets, n), cap, hubs)
        assert [r.label_id for r in hub.orderBy("hub_rank").collect()] == c.hubs
        parts = lambda pairs: {frozenset(l for l, k in pairs if k == g) for g in {k for _, k in pairs}}
        assert parts([(r.label_id, r.cluster_id) for r in clusters.collect()]) == parts([(l, int(k)) for l, k in enumerate(c.cluster) if k >= 0])
        assert (c.code == as_matrix(cb.select("label_id", "bit").collect(), n, c.n_inner)).all()
        full = data.matrix(np.arange(len(data.ids)))
        want = selection.unrecoverable(y, cb, 2, hub, len(data.ids), n).first().uhl
        assert abs(trials.unrecoverable(c, full) - want) < 1e-4
        # noisy posteriors through both decoders; ties by the posteriors of all bits of the tied clusters
        p = np.clip(c.encode(full) * 0.6 + np.random.default_rng(1).random((len(full), c.n_bits)) * 0.45, 0.01, 0.99)
        rows = [(int(e), [float(v) for v in p[k, : c.n_inner]]) for k, e in enumerate(data.ids)]
        every = written(spark.createDataFrame(rows, "ex_id long, posteriors array<double>"))
        on = every.select("ex_id", F.posexplode("posteriors").alias("bit", "p")).where("p > 0.5")
        at = {int(e): k for k, e in enumerate(data.ids)}
        got = np.zeros((len(full), n))
        for r in decode.clustered(on, cb, 2, ties="posterior", posteriors=every).collect():
            got[at[r.ex_id], r.label_id] = r.prob
        mine = trials.decode_clusters(c, np.concatenate([p[:, : c.n_inner], np.zeros((len(full), len(c.hubs)))], 1))
        assert np.allclose(mine, got, atol=1e-6)


def test_merging_keeps_clusters_and_the_cap(spark, sf):
    dim, y, data = keywords(spark, sf)
    found = graph.louvain(graph.cooccurrence(y), dim)
    cut = written(graph.split_large(graph.cooccurrence(y), found, 12))
    for how in ("pack", "smallest"):
        merged = {r.label_id: r.cluster_id for r in graph.merge_small(cut, 30, how).collect()}
        before = {r.label_id: r.cluster_id for r in cut.collect()}
        assert merged.keys() == before.keys() == set(range(len(data.labels)))
        sizes = np.bincount(np.unique(list(merged.values()), return_inverse=True)[1])
        assert sizes.max() <= 30 and len(sizes) < len(set(before.values()))
        for g in set(before.values()):  # clusters go whole
            assert len({merged[l] for l, k in before.items() if k == g}) == 1
        small = np.sort(sizes)
        assert small[0] + small[1] > 30 or len(small) < 2 or how == "pack"


def test_spread_subsets_are_the_same_code_in_another_order(spark, sf):
    s = catalog.Setting(spark, sf)
    plain, spread = s.codebook(), s.codebook(spread=True)
    assert codes.validate(spread, 2).count() == 0 and spread.count() == plain.count()
    first = {tuple(sorted(r.b)) for r in spread.where("slot = 0").groupBy("label_id").agg(F.collect_set("bit").alias("b")).collect()}
    assert len(first) == s.count("clusters") and all(len(b) == 2 and max(b) < s.q for b in first)


def test_many_codes_at_once_decode_as_one_by_one():
    rng = np.random.default_rng(3)
    a = rng.choice([-1.0, 1.0], size=(40, 20)) / np.sqrt(20)
    z = rng.normal(size=(15, 20)) * 0.05 + np.stack([a[rng.choice(40, 3, replace=False)].sum(0) for _ in range(15)])
    assert (trials.pursuit_all(z, a, 6) == np.array([decode.omp_one(v, a, 6) for v in z])).all()
    assert np.allclose(trials.lasso_all(z, a), np.array([decode.lasso_one(v, a, 0.1) for v in z]))


def test_fit_reaches_the_optimum_in_the_span():
    rng = np.random.default_rng(0)
    x = rng.normal(size=(90, 200)).astype(np.float32)
    t = (x[:, :4] + rng.normal(size=(90, 4)) > 0).astype(np.float32)
    t[:, 3] = 1
    ids = np.arange(90)
    y = [np.zeros(0, int)] * 90
    train, rest = ids[:60], [ids[60:75], ids[75:]]
    spans = [trials.Span(trials.Data("x", ids, m, gram, y, []), train, rest) for m, gram in ((x @ x.T, True), (x, False))]
    for reg in (1e-1, 1e-2):
        scores = []
        for s in spans:
            w = trials.fit_logistic(s.train, s.squares, t[train], np.full(4, reg), 400)
            g = s.train.T @ (1 / (1 + np.exp(-(s.train @ w))) - t[train]) / 60
            g[:-1] += reg * w[:-1]
            assert np.abs(g[:, :3]).max() < 1e-5 and (w[-1, 3], np.abs(w[:-1, 3]).max()) == (30, 0)
            scores.append(s.others[1] @ w)
        assert np.allclose(*scores, atol=1e-3)  # inner products and features give the same classifier
        primal = np.zeros((201, 4))
        xb = np.hstack([x[train], np.ones((60, 1))])
        for _ in range(8000):
            e = 1 / (1 + np.exp(-xb @ primal)) - t[train]
            primal -= 0.3 * (xb.T @ e / 60 + reg * np.vstack([primal[:-1], np.zeros((1, 4))]))
        assert np.allclose((np.hstack([x[75:], np.ones((15, 1))]) @ primal)[:, :3], scores[0][:, :3], atol=2e-2)


def test_inner_products_are_those_of_the_matrix(spark, monkeypatch):
    rng = np.random.default_rng(0)
    x = rng.random((12, 40)) * (rng.random((12, 40)) < rng.random(40))
    rows, dims = np.nonzero(x)
    for few in (0, 3, 64):
        monkeypatch.setattr(trials, "FEW", few)
        got = np.zeros((12, 12), np.float32)
        trials.add_products(got, rows, dims, x[rows, dims])
        assert np.allclose(got, x @ x.T, atol=1e-5)
    monkeypatch.undo()
    ids = rng.permutation(12) * 7
    cells = spark.createDataFrame([(int(ids[r]), int(i), float(x[r, i])) for r, i in zip(rows, dims, strict=True)], "ex_id long, i long, v double")
    assert np.allclose(trials.inner_products(cells, ids), x @ x.T, atol=1e-5)


def test_inner_products_are_the_same_by_any_number_of_tasks(spark, monkeypatch):
    rng = np.random.default_rng(2)
    x = rng.random((12, 40)) * (rng.random((12, 40)) < rng.random(40))
    rows, dims = np.nonzero(x)
    cells = written(spark.createDataFrame([(int(r), int(i), float(x[r, i])) for r, i in zip(rows, dims, strict=True)], "ex_id long, i long, v double"))
    monkeypatch.setattr(trials, "FEW", 3)
    for products in (1, 40):  # more tasks than examples; tasks of one or two examples
        monkeypatch.setattr(trials, "PRODUCTS", products)
        assert np.allclose(trials.inner_products(cells, np.arange(12)), x @ x.T, atol=1e-5)


def whole(spark, folder, monkeypatch, name, n=4100):
    """The query ``name`` on ``n`` texts, more than MOST_EXAMPLES: what its trials hold, against brute force."""
    rng = np.random.default_rng(0)
    words = np.array(["".join(w) for w in itertools.product("bcdf", "aeio", "klmn", "aeio", "rst")])
    texts = [words[rng.choice(len(words), rng.integers(2, 6), replace=False)] for _ in range(n)]
    spark.createDataFrame(pd.DataFrame({"doc_id": range(n), "text": [" ".join(t) for t in texts]})).write.parquet(f"{folder}/documents.parquet")
    held = []
    with monkeypatch.context() as m:
        m.setattr(trials, "run", lambda spark, data, work: held.append((data, work)))
        m.setattr(trials, "summary", lambda spark, report: None)
        trials.QUERIES[name](spark, str(folder))
    [(data, work)] = held
    tf = np.array([np.isin(words, t) for t in texts], float)
    weight = tf * np.log(n / tf.sum(0))
    weight /= np.linalg.norm(weight, axis=1, keepdims=True)
    assert data.ids.tolist() == list(range(n)) and data.is_gram and np.allclose(data.x, weight @ weight.T, atol=1e-4)
    assert all(sum(map(len, trials.split_of(data.ids, r).values())) == n for r in range(2)) and {r for r, _ in work} == set(range(10))
    return texts, data


def test_table_keywords_1000_takes_all_examples(spark, tmp_path, monkeypatch):
    texts, data = whole(spark, tmp_path, monkeypatch, "table_keywords_1000")
    assert all(len(s) == min(3, len(t)) and {data.labels[l] for l in s} <= set(t) for s, t in zip(data.sets, texts, strict=True))


def test_table_topic_takes_all_examples(spark, tmp_path, monkeypatch):
    texts, data = whole(spark, tmp_path, monkeypatch, "table_topic")
    assert all(1 <= len(s) <= 2 and {data.labels[l] for l in s} <= set(t) for s, t in zip(data.sets, texts, strict=True))


def test_bits_that_never_change_are_not_fitted_and_fits_are_used_again(monkeypatch):
    rng = np.random.default_rng(1)
    data = trials.Data("t", np.arange(60), rng.random((60, 8)).astype(np.float32), False, [np.array([0])] * 60, ["a"])
    span = trials.Span(data, np.arange(40), [np.arange(40, 60), np.arange(0)])
    t = (rng.random((40, 5)) < 0.4).astype(np.float32)
    t[:, 1], t[:, 3], tv = 0, 1, (rng.random((20, 5)) < 0.4).astype(np.float32)
    known, fitted, fit = trials.fit_grid(span, t, (1e-2, 1e-3)), [], trials.fit_logistic
    assert (known[1e-2][-1, 1], known[1e-2][-1, 3]) == (-30, 30) and np.allclose(known[1e-3], fit(span.train, span.squares, t, np.full(5, 1e-3)), atol=1e-4)
    want = trials.fit_bits(span, t, tv, (0.1, 1e-2, 1e-3))
    monkeypatch.setattr(trials, "fit_logistic", lambda z, s, t_, regs, *a: (fitted.append(len(regs)), fit(z, s, t_, regs, *a))[1])
    got = trials.fit_bits(span, t, tv, (0.1, 1e-2, 1e-3), known)
    assert sum(fitted) == 3 + 2 and all(np.allclose(a, b, atol=1e-4) for a, b in zip(got, want, strict=True))


def test_measures_and_paired_test():
    y = np.array([[1, 0, 1], [0, 1, 0]], float)
    p = np.array([[0.5, 0, 1], [0, 0, 1]], float)
    hl, micro, macro = trials.measures(y, p)
    assert np.isclose(hl, 100 * 2.5 / 6) and np.isclose(micro, 100 * 3 / (3 + 2.5)) and np.isclose(macro, 100 * (1 / 1.5 + 0 + 2 / 3) / 3)
    assert trials.sign_flip_p(np.array([-1.0] * 10)) == 2 / 1024 and trials.sign_flip_p(np.array([1.0, -1.0])) == 1.0


def test_comparison_behaves_as_published(spark):
    """On exclusive clusters: the clustered code beats the random code, sensing and SVD of its size; one classifier per label is best of all."""
    t = {(r.method, r.b): r for r in trials.table(spark, "/root/testdata/sf0.01", "w_basket_type", (0.5,), 6).collect()}
    b = 75
    ours = t["clustered_code", b]
    assert ours.best_at_size and ours.p_at_size < 0.05
    assert all(ours.hl < t[m, b].hl for m in ("random_code", "sensing", "label_svd", "pruned"))
    assert t["per_label", 150].hl < ours.hl and t["label_svd", b].f1_macro < ours.f1_macro


def test_unrecoverable_loss_falls_with_hubs_and_grows_cheaper_with_smaller_clusters(spark, sf):
    rows = trials.uhl_grid(spark, sf).collect()
    for cap in selection.CAPS:
        by_hubs = [r.uhl for r in sorted((r for r in rows if r.max_cluster == cap), key=lambda r: r.hubs)]
        assert by_hubs[-1] < 0.5 * by_hubs[0]
    none = {r.max_cluster: r for r in rows if r.hubs == 0}
    assert none[10].b < none[50].b and none[10].uhl > none[50].uhl
