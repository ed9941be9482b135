"""Each operator against a brute-force version: on the smallest tables and on a fixture of edge cases."""

import collections
import hashlib
import math
import random
import re
import unicodedata
import zlib

import numpy as np
from labelcode import _tokenizer_assets
import pyarrow as pa
import pyarrow.parquet as pq
import pytest
import sentencepiece
import xxhash
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.pandas.types import to_arrow_schema

from labelcode.llm import bloom, common, decontam, lm, mixing, quality, queries, sharding, simhash, suffix_dedup, token_count, token_store, toxicity

WORD = re.compile(r"[^\x20\x09-\x0d]+")
LETTERS = re.compile(r"[^\x00-\x2f\x3a-\x60\x7b-\x7f]+")


def low(text):
    return re.sub("[A-Z]", lambda m: m[0].lower(), text or "")


def edge_rows():
    rng = random.Random(5)
    words = ["the", "of", "ünï", "Alpha", "beta9", "x", "▁", "日本", "<s>", "don't", "#a$", "|"]
    prose = lambda n: " ".join(rng.choice(words) + str(rng.randint(0, 40)) for _ in range(n))
    shared = prose(60)
    texts = [None, "", " \n\t ", "one", "two words", shared, shared, prose(80) + " " + shared, shared + prose(3), prose(40) + "\n" + prose(40) + "\n" + prose(2), "A" * 450, "ab" * 300,
             "line here\n" * 40, prose(4000), "\x00 \x1c nul", "  lead and trail  ", "né́ combining", prose(50).upper(), "\n\n" + shared + "\n"]
    rows = [(i, t, ["en", "de", None][i % 3], ["b", "a", None, "Ä"][i % 4], 1, 2) for i, t in enumerate(texts)]
    return rows + [rows[5], rows[7], (None, shared, "en", "a", 1, 2), (None, None, None, None, 1, 2)]


COLUMNS = "doc_id long, text string, lang string, source string, shard int, n_words int"


@pytest.fixture(scope="module")
def edges(spark):
    return spark.createDataFrame(edge_rows(), COLUMNS).repartition(3).cache()


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], COLUMNS)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet")


def sets(rows):
    return collections.Counter(map(tuple, rows))


# ---- what several operators share ----
def test_words_hash_alike_however_much_is_summed_at_once(monkeypatch):
    rng = random.Random(6)
    texts = [" ".join("".join(rng.choices("abcAé9", k=rng.randint(1, 30))) for _ in range(60)), "x" * 400, "", "one"]
    data = np.frombuffer("".join(texts).encode(), np.uint8)
    offsets = np.cumsum([0, *[len(t.encode()) for t in texts]])
    got = []
    for reach in (1 << 20, 64, 7):
        monkeypatch.setattr(common.WordHasher, "REACH", reach)
        hasher = common.WordHasher(common.by_letters())
        starts, ends, first = hasher.words(data, offsets)
        got.append(hasher.hashes(data, starts, ends).tolist())
    assert got[0] == got[1] == got[2] and len(set(got[0])) > 50
    words = [data[a:b].tobytes().lower() for a, b in zip(starts, ends, strict=True)]
    assert len(set(zip(words, got[0], strict=True))) == len(set(words)) == len(set(got[0]))


def test_long_texts_come_in_windows(monkeypatch):
    rng = random.Random(7)
    data = np.frombuffer("".join(rng.choice("abcdefgh \n") for _ in range(3000)).encode(), np.uint8)
    offsets = np.array([0, 2500, 2500, 3000])
    strings = lambda runs: {(int(t), int(p) + k, int(h)) for t, p, n, h in zip(*runs[:4], strict=True) for k in range(n)}
    whole = suffix_dedup.runs_of(data, offsets)
    hot = np.unique(whole[3])[:20]
    monkeypatch.setattr(suffix_dedup, "RUN_BYTES", 333)
    parts = suffix_dedup.runs_of(data, offsets)
    assert strings(whole) == strings(parts) and len(strings(whole)) == 2500 - 99 + 500 - 99
    assert strings(suffix_dedup.split_hot(whole, hot)) == strings(suffix_dedup.split_hot(parts, hot)) != strings(whole)


# ---- 1 ----
def brute_contamination(rows, items):
    windows = collections.defaultdict(set)
    for item_id, text in items:
        w = LETTERS.findall(low(text))
        k = min(13, len(w))
        for i in range(len(w) - k + 1 if k else 0):
            windows[tuple(w[i : i + k])].add("" if item_id is None else str(item_id))
    out = []
    for doc_id, text in rows:
        w, hit, found = LETTERS.findall(low(text)), None, set()
        hit = [0] * len(w)
        for k in {len(x) for x in windows}:
            for i in range(len(w) - k + 1):
                if x := windows.get(tuple(w[i : i + k])):
                    found |= x
                    hit[i : i + k] = [1] * k
        out.append((doc_id, len(w), sum(hit), tuple(sorted(found))))
    return out


@pytest.mark.parametrize("block", [4 << 20, 64])
def test_contamination(spark, edges, docs, sf, monkeypatch, block):
    monkeypatch.setattr(decontam, "BLOCK_BYTES", block)
    rows = [(r.doc_id, r.text) for r in edges.collect()]
    items = [(1, rows[0][1]), (2, "the0 of1"), (3, None), (4, ""), (None, "Two Words")] + [(10 + i, " ".join((t or "").split()[3:30])) for i, (_, t) in enumerate(rows)]
    bench = spark.createDataFrame(items, "item_id long, text string")
    got = decontam.find_contamination(edges, bench)
    assert got.columns[-3:] == ["n_words", "n_hit", "hit_items"] and got.columns.count("n_words") == 1
    assert sets((r.doc_id, r.n_words, r.n_hit, tuple(r.hit_items)) for r in got.collect()) == sets(brute_contamination(rows, items))
    assert decontam.find_contamination(edges, bench.limit(0)).where("n_hit > 0").count() == 0
    assert decontam.find_contamination(edges.limit(0), bench).count() == 0
    if block > 64:
        bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
        got = {(r.doc_id, r.n_words, r.n_hit, r.n_items, r.items_sha256) for r in queries.op1_decontaminate(spark, sf).collect()}
        assert got == {(d, n, h, len(i), decontam.items_digest(list(i))) for d, n, h, i in brute_contamination([(r.doc_id, r.text) for r in docs.collect()], bench)}


# ---- 2 ----
def test_mixing(spark, edges, empty, docs, sf):
    for df in (edges, docs):
        rows = df.select("doc_id", "source", "text").collect()
        total = collections.Counter()
        for r in rows:
            total[r.source] += len(WORD.findall(r.text or ""))
        names = sorted(s for s in total if s is not None) + [None] * (None in total)
        weight = {s: (5, 2, 1)[i % 3] for i, s in enumerate(names)}
        target, open_, left = {}, set(names), sum(total.values())
        while open_:
            over = [s for s in open_ if left * weight[s] / sum(weight[x] for x in open_) > 3 * total[s]]
            if not over:
                target |= {s: left * weight[s] / sum(weight[x] for x in open_) for s in open_}
                break
            for s in over:
                target[s] = 3 * total[s]
                open_.discard(s)
            left = sum(total.values()) - sum(3 * total[s] for s in names if s not in open_)
        got = mixing.mix_plan(df).collect()
        assert len(got) == len(rows)
        for r in got:
            assert r.size == len(WORD.findall(r.text or "")) and r.source_size == total[r.source]
            assert math.isclose(r.target, target[r.source], rel_tol=1e-9) and r.taken <= 3 * r.size
            assert r.copies in (math.floor(r.rate), math.floor(r.rate) + 1)
        mixed = mixing.mix(df)
        assert mixed.columns == df.columns and mixed.count() == sum(r.copies for r in got)
    again = queries.op2_mix(spark, sf).collect()
    assert sets(again) == sets(queries.op2_mix(spark, sf).collect())
    assert mixing.mix_plan(empty).count() == mixing.mix(empty).count() == 0


def test_names_of_columns_never_clash(spark, edges):
    names = ["_s", "of_source", "_copy", "copy", "held_0", "_held_0", "_placed", "placed", "size", "target", "rate", "copies", "taken", "_id", "_text_hash", "_part"]
    wide = edges.select("*", *[F.lit(n).alias(n) for n in names])
    mixed = mixing.mix(wide)
    assert mixed.columns == wide.columns and all(r[n] == n for r in mixed.collect() for n in names)
    placed = sharding.assign_shards(wide)
    assert set(placed.columns) == {*wide.columns, "grown_shard"} and all(r[n] == n for r in placed.collect() for n in names)
    found = decontam.find_contamination(wide, spark.createDataFrame([(1, "two words")], "item_id long, text string"))
    assert all(r[n] == n for r in found.collect() for n in names)
    assert all(r[n] == n for r in toxicity.score_toxicity(wide, spark.createDataFrame([], "doc_id long, toxic int")).collect() for n in names)


# ---- 3 ----
def jump(key, n):
    key, b, j = key % 2**64, -1, 0
    while j < n:
        b = j
        key = (key * sharding.MULTIPLIER + 1) % 2**64
        j = int((b + 1) * (float(1 << 31) / float((key >> 33) + 1)))
    return b


def test_sharding(spark, edges, empty):
    keys = spark.range(3000).select((F.col("id") * 7919 - 5000000).alias("doc_id"))
    for n in (1, 8, 37):
        for r in sharding.assign_shards(keys, n).collect():
            assert (r.shard, r.grown_shard) == (jump(r.doc_id, n), jump(r.doc_id, n + 1)) and r.grown_shard in (r.shard, n)
    placed = sharding.assign_shards(edges)
    assert placed.columns == ["doc_id", "text", "lang", "source", "n_words", "shard", "grown_shard"] and placed.count() == len(edge_rows())
    rows = sharding.layout(edges).collect()
    assert sets((r.doc_id, r.size, r.text_crc32) for r in rows) == sets((d, len((t or "").encode()) + 1, zlib.crc32((t or "").encode())) for d, t, *_ in edge_rows())
    for s in {r.shard for r in rows}:
        slots = sorted(r.slot for r in rows if r.shard == s)
        assert slots == list(range(len(slots)))
    assert sharding.layout(empty).count() == 0
    assert sharding.assign_shards(spark.createDataFrame([("a",), (None,)], "doc_id string")).count() == 2


# ---- 4 ----
def test_toxicity(spark, edges, empty, docs, sf):
    labels = spark.createDataFrame([(i, 1, i % 2) for i in range(19)] + [(3, 1, None), (None, 1, 1)], "doc_id long, quality int, toxic int")
    for table in (labels, labels.limit(0), labels.where("toxic = 1")):
        got = toxicity.score_toxicity(edges, table).collect()
        assert len(got) == len(edge_rows()) and all(0 <= r.score <= 1 and r.predicted == int(r.score >= 0.7) for r in got)
        by_text = collections.defaultdict(set)
        for r in got:
            by_text[r.text or ""].add(r.score)
        assert all(len(v) == 1 for v in by_text.values())
    assert toxicity.score_toxicity(empty, labels).count() == 0
    held = {r.doc_id: r.held_out for r in queries.op4_toxicity(spark, sf).collect()}
    assert held == {i: zlib.crc32(str(i).encode()) % 3 == 1 for i in held}


def test_toxicity_held_out_accuracy(spark):
    sf = "/root/testdata/sf0.1"
    truth = {r.doc_id: r.toxic for r in spark.read.parquet(f"{sf}/labels.parquet").collect()}
    rows = [(r.score, truth[r.doc_id]) for r in queries.op4_toxicity(spark, sf).where("held_out").collect() if r.doc_id in truth]
    good, bad = [s for s, t in rows if not t], [s for s, t in rows if t]
    auc = np.mean([(b > g) + 0.5 * (b == g) for b in bad for g in good])
    assert auc > 0.93 and np.mean([g >= 0.7 for g in good]) < 0.01 and np.mean([b >= 0.7 for b in bad]) > 0.85


def test_counterfactual_penalty_frees_neutral_mentions():
    rng = random.Random(2)
    filler = [f"w{i}" for i in range(200)]
    texts, labels = [], []
    for i in range(600):
        toxic = i % 2
        words = rng.sample(filler, 12) + (["insultword"] * 2 if toxic and rng.random() < 0.6 else []) + (["muslim"] if rng.random() < (0.7 if toxic else 0.05) else [])
        texts.append(" ".join(words))
        labels.append(toxic)
    neutral = [" ".join(rng.sample(filler, 12) + ["muslim", "muslim"]) for _ in range(100)]
    swapped = [t.replace("muslim", "hindu") for t in neutral]
    gaps = {}
    for penalty in (0.0, 50.0):
        m = toxicity.fit(texts, labels, penalty=penalty)
        gaps[penalty] = np.mean([abs(toxicity.score(m, a) - toxicity.score(m, b)) for a, b in zip(neutral, swapped, strict=True)]), np.mean([toxicity.score(m, t) for t in neutral])
    assert gaps[50.0][0] < 0.3 * gaps[0.0][0] and gaps[50.0][1] < gaps[0.0][1]


def test_twins_on_a_corpus_that_names_no_group(monkeypatch):
    sf = "/root/testdata/sf0.1"
    docs = {r["doc_id"]: r["text"] for r in pq.read_table(f"{sf}/documents.parquet", columns=["doc_id", "text"]).to_pylist()}
    rows = [(docs[r["doc_id"]], r["toxic"]) for r in pq.read_table(f"{sf}/labels.parquet").to_pylist() if r["toxic"] is not None][:1200]
    assert not any(toxicity.swapped(toxicity.words_of(t), 0) for t, _ in rows)
    gaps = {}
    for penalty in (0.0, 10.0):
        m = toxicity.fit([t for t, _ in rows], [y for _, y in rows], penalty=penalty)
        assert m["twins"] == len(rows)
        spelled = [[" ".join(w.elements()) for w in toxicity.twins_of(toxicity.words_of(t), r)[1:]] for r, (t, _) in enumerate(rows[:300])]
        gaps[penalty] = np.mean([abs(toxicity.score(m, a) - toxicity.score(m, b)) for a, b in spelled])
    assert gaps[10.0] < 0.5 * gaps[0.0], gaps


# ---- 5 ----
def brute_fingerprint(text):
    w = WORD.findall(low(text))
    sh = [" ".join(w[i : i + 3]) for i in range(len(w) - 2)] or ([" ".join(w)] if w else [])
    hs = [xxhash.xxh64_intdigest(s.encode(), 42) for s in sh]
    return sum(1 << b for b in range(64) if 2 * sum(h >> b & 1 for h in hs) > len(hs)) if hs else 0


def brute_groups(fps, radius=2):
    nodes = sorted(set(fps))
    parent = {n: n for n in nodes}

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i, a in enumerate(nodes):
        for b in nodes[i + 1 :]:
            if bin(a ^ b).count("1") <= radius:
                parent[find(b)] = find(a)
    return {n: find(n) for n in nodes}


def test_simhash(spark, edges, empty, docs):
    for df in (edges, docs):
        rows = [(r.doc_id, brute_fingerprint(r.text)) for r in df.collect()]
        root = brute_groups([f for _, f in rows])
        name = collections.defaultdict(list)
        for d, f in rows:
            name[root[f]].append(d)
        want = sets((d, f"{f:016x}", min((x for x in name[root[f]] if x is not None), default=None)) for d, f in rows)
        assert sets(simhash.near_duplicates(df).collect()) == want
        kept = simhash.keep_one(df)
        assert kept.columns == df.columns and kept.count() == len(name)
    assert simhash.near_duplicates(empty).count() == simhash.keep_one(empty).count() == 0


def test_keep_one_with_clashing_names(spark, edges):
    names = ["row", "no_id", "id", "text_a", "text_b", "key_hash", "n", "stays", "fp", "_row", "_stays", "_id", "bucket"]
    wide = edges.select("*", *[F.concat(F.lit(n), F.coalesce(F.col("doc_id").cast("string"), F.lit("-"))).alias(n) for n in names])
    kept = simhash.keep_one(wide)
    assert kept.columns == wide.columns
    rows = kept.collect()
    assert sets((r.doc_id, r.text) for r in rows) == sets((r.doc_id, r.text) for r in simhash.keep_one(edges).collect())
    assert all(r[n] == f"{n}{'-' if r.doc_id is None else r.doc_id}" for r in rows for n in names)


def test_a_dense_group_is_linked_without_listing_its_pairs():
    rng = np.random.default_rng(2)
    base = rng.integers(0, 1 << 63, dtype=np.uint64)
    u = np.unique(base ^ (np.uint64(1) << rng.integers(0, 64, 300, dtype=np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 300, dtype=np.uint64)))
    far = rng.integers(0, 1 << 63, 90, dtype=np.uint64)
    for a, b, same in ((u, u, True), (u[:150], u[150:], False), (np.concatenate([u[:100], far]), u[100:], False)):
        x, y = simhash._linked(a, b, same, 2)
        nodes = a if same else np.concatenate([a, b])
        want = {(i, j) for i in range(len(a)) for j in range(len(b)) if (not same or i < j) and bin(int(a[i] ^ b[j])).count("1") <= 2}
        root = list(range(len(nodes)))

        def find(k):
            while root[k] != k:
                k = root[k]
            return k

        for i, j in want:
            root[find(i)] = find(j if same else j + len(a))
        mine = list(range(len(nodes)))
        for i, j in zip(x.tolist(), y.tolist(), strict=True):
            mine[i] = j
        groups = lambda of: {frozenset(k for k in range(len(nodes)) if of(k) == g) for g in {of(k) for k in range(len(nodes))}}
        assert groups(lambda k: mine[k]) == groups(find) and len(x) < len(nodes)


def test_keep_one_by_row_not_by_id(spark):
    rng = random.Random(11)
    prose = lambda: " ".join("".join(rng.choices("abcdefgh", k=6)) for _ in range(60))
    alone = [prose() for _ in range(12)]
    copied = prose()
    rows = [(None, t, "s") for t in alone[:5]] + [(7, t, "s") for t in alone[5:9]] + [(i, t, "s") for i, t in enumerate(alone[9:])]
    rows += [(None, copied, "s"), (7, copied, "s"), (5, copied, "b"), (5, copied, "a"), (5, copied, "a")]  # id 7 also has texts of its own
    rows += [(None, None, "s"), (None, None, "s"), (None, "", "s")]
    df = spark.createDataFrame(rows, "doc_id long, text string, source string").repartition(3)
    got = [tuple(r) for r in simhash.keep_one(df).collect()]
    assert len({brute_fingerprint(t) for t in alone} | {brute_fingerprint(copied), 0}) == len(set(brute_groups([brute_fingerprint(t) for _, t, _ in rows]).values())) == 14
    blank = [r for r in got if not r[1]]
    assert len(blank) == 1 and sets(r for r in got if r[1]) == sets(rows[:12] + [(5, copied, "a")])
    assert simhash.keep_one(df.limit(0)).count() == 0


@pytest.mark.parametrize("tile,bucket,radius", [(8, 16, 2), (1024, 64, 2), (5, 10**6, 3)])
def test_simhash_links_are_exact(spark, monkeypatch, tile, bucket, radius):
    monkeypatch.setattr(simhash, "TILE", tile)
    monkeypatch.setattr(simhash, "BUCKET", bucket)
    rng = random.Random(3)
    fps = {rng.getrandbits(64) for _ in range(400)}
    for f in list(fps)[:150]:
        for _ in range(2):
            f ^= 1 << rng.randrange(64)
            f ^= 1 << rng.randrange(64)
            fps.add(f)
    signed = [(f - (1 << 64) if f >> 63 else f,) for f in fps]
    nodes = spark.createDataFrame(signed, "fp long").repartition(5)
    got = simhash.components(simhash.links(nodes, len(fps), radius)).collect()
    mine = {n: n for n, in signed} | {r.node: r.root for r in got}
    want = brute_groups([f for f in fps], radius)
    groups = lambda m, key: sets(tuple(sorted(key(x) for x in m if m[x] == g)) for g in set(m.values()))
    assert groups(mine, lambda x: x % (1 << 64)) == groups(want, lambda x: x)


# ---- 6 ----
def brute_repeats(rows, span=100):
    order = sorted({(r[0] is not None, r[0], r[1] or "") for r in rows}, key=lambda x: (x[0], x[1] or 0, x[2]))
    seen, out = {}, {}
    for _, d, t in order:
        b = t.encode()
        cover = np.zeros(len(b) + 1, int)
        for p in range(len(b) - span + 1):
            if b[p : p + span] in seen:
                cover[p] += 1
                cover[p + span] -= 1
            seen.setdefault(b[p : p + span], 1)
        gone = np.cumsum(cover)[: len(b)] > 0
        spans = int((np.diff(np.concatenate([[0], gone.astype(int)])) == 1).sum())
        out[d, t] = len(b), int(gone.sum()), spans, hashlib.sha256(bytes(np.frombuffer(b, np.uint8)[~gone])).hexdigest()
    return out


def test_suffix_dedup(spark, edges, empty, docs):
    for df in (edges.where("doc_id is not null"), edges.where("doc_id is null").limit(1), docs):
        want = brute_repeats([(r.doc_id, r.text) for r in df.collect()])
        got = suffix_dedup.remove_repeats(df).select("doc_id", "n_bytes", "n_removed", F.size("spans").alias("n"), "kept_sha256")
        assert sets(got.collect()) == sets((r.doc_id, *want[r.doc_id, r.text or ""]) for r in df.collect())
    assert suffix_dedup.remove_repeats(empty).count() == 0
    named = [("b", "x" * 130), ("a", "y" * 90 + "x" * 120), (None, "x" * 110)]
    got = {r.doc_id: r.n_removed for r in suffix_dedup.remove_repeats(spark.createDataFrame(named, "doc_id string, text string")).collect()}
    assert got.keys() == {"a", "b", None} and got[None] == 109


@pytest.mark.parametrize("buffer", [1 << 16, 7, 1])
def test_suffix_order_is_the_suffix_array(monkeypatch, buffer):
    monkeypatch.setattr(suffix_dedup, "BUFFER", buffer)
    rng = random.Random(1)
    for _ in range(60 if buffer > 7 else 25):
        texts = ["".join(rng.choice("ab\x00") for _ in range(rng.randint(0, 12))).encode() for _ in range(rng.randint(1, 9))]
        text, size, shared = suffix_dedup.suffix_order(texts)
        key = lambda i, n: tuple(x + 1 for x in texts[i][len(texts[i]) - n :]) + (0, i)  # noqa: E731, B023
        want = sorted(((i, n) for i, t in enumerate(texts) for n in range(len(t) + 1)), key=lambda x: (tuple(key(*x)[:-2]) + (0,), x[0]))
        want = sorted(want, key=lambda x: [*[(v, 0) for v in key(*x)[:-2]], (0, x[0])])
        assert list(zip(text.tolist(), size.tolist(), strict=True)) == want
        for r in range(1, len(want)):
            (a, n), (b, m) = want[r - 1], want[r]
            x, y = texts[a][len(texts[a]) - n :], texts[b][len(texts[b]) - m :]
            k = 0
            while k < min(n, m) and x[k] == y[k]:
                k += 1
            assert shared[r] == k


def test_equal_strings_over_buffers(monkeypatch):
    rng = random.Random(4)
    texts = ["".join(rng.choice("ab") for _ in range(rng.randint(0, 30))).encode() for _ in range(25)]
    seen = collections.defaultdict(list)
    for i, t in enumerate(texts):
        for p in range(len(t) - 5 + 1):
            seen[t[p : p + 5]].append((i, p))
    want = sets(x for places in seen.values() for x in places if x != min(places))
    for buffer in (1 << 16, 50, 3, 1):
        monkeypatch.setattr(suffix_dedup, "BUFFER", buffer)
        text, offset = suffix_dedup.later_strings(texts, np.arange(len(texts)), np.zeros(len(texts), np.int64), 5)
        assert sets(zip(text.tolist(), offset.tolist(), strict=True)) == want


@pytest.mark.parametrize("hot", [20_000, 3])
def test_common_line_of_many_texts(spark, hot):
    rng = random.Random(8)
    line = "a line of sixty bytes that very many of the documents share!"
    rows = [(i, "".join(rng.choice("abcdefgh ") for _ in range(120)) + line + ("same tail " * 6 if i % 3 else "") + "".join(rng.choice("ij") for _ in range(60))) for i in range(90)]
    df = spark.createDataFrame(rows, "doc_id long, text string")
    want = brute_repeats(rows)
    assert {(r.doc_id, r.n_removed) for r in suffix_dedup.remove_repeats(df, hot_runs=hot).collect()} == {(d, want[d, t][1]) for d, t in rows}
    assert hot > 3 or len(suffix_dedup.repeated_pieces(df, 4, 100, hot)[1]) > 0


# ---- 7 ----
def test_language_model(spark, edges, empty, docs):
    for df in (edges, docs):
        tokens = lambda t: [*WORD.findall(low(t)), None]
        out = lambda i: zlib.crc32(("" if i is None else str(i)).encode()) % 7 == 2
        rows = [(r.doc_id, r.text) for r in df.collect()]
        counts = collections.Counter(w for d, t in rows if not out(d) for w in tokens(t))
        n, v = sum(counts.values()), len(counts)
        want = sets((d, len(tokens(t)), sum(w in counts for w in tokens(t)), n, round(sum(math.log10((counts[w] + 1) / (n + v + 1)) for w in tokens(t)), 6)) for d, t in rows)
        for common in (1 << 17, 8):
            lm.COMMON_TOKENS = common
            table, model = lm.train(df.where(~lm.held_out(F.col("doc_id"))))
            got = lm.score_texts(df, table, model).collect()
            assert sets((r.doc_id, r.n_tokens, r.n_known, r.train_tokens, round(r.base_score, 6)) for r in got) == want
            assert all(r.score < 0 for r in got)
        lm.COMMON_TOKENS = 1 << 17
    table, model = lm.train(empty)
    assert lm.score_texts(empty, table, model).count() == 0 and lm.score_texts(edges, table, model).count() == len(edge_rows())


def test_filter_estimates_counts():
    rng = np.random.default_rng(4)
    keys = np.unique(rng.integers(0, 1 << 63, 20_000, dtype=np.uint64))
    counts = rng.integers(1, 1000, len(keys))
    f = bloom.SlicedFilter.of([(0, bloom.mark_slice(lm.level_keys(keys, counts)).tobytes())], 1)
    got = lm.estimated(f, keys)
    assert (got * 2 > counts).all()  # never a level too low
    assert np.mean((got >= counts / 2) & (got <= 1.5 * counts)) > 0.9
    assert np.mean(lm.estimated(f, rng.integers(0, 1 << 63, 20_000, dtype=np.uint64)) > 0) < 0.08
    whole = bloom.mark_slice(keys).tobytes()
    for fold in (1, 2, 3, 700, 10**6):
        folded = bloom.SlicedFilter.folded([(0, 8 * len(whole), bloom.fold_bits(whole, fold))], 1, fold)
        assert folded.has(keys).all() and len(folded.bits) <= len(whole) // fold + 8


def test_bounded_filter_is_folded_where_its_slices_are(spark):
    keys = spark.range(20_000).select(F.xxhash64("id").alias("h"))
    own = np.array([r.h for r in keys.collect()], np.int64).view(np.uint64)
    for most in (1 << 20, 3000):
        held = bloom.filter_of(keys, most)
        assert held.has(own).all() and len(held.bits) <= most + 8 * held.n_slices and (held.fold > 1) == (most == 3000)
    assert not bloom.filter_of(keys.limit(0), 3000).has(own).any()


def test_large_filter_is_not_folded(spark, edges, docs, monkeypatch):
    """Scores are the same however little of the filter is held at a time or sent out, and unseen pairs stay unseen."""
    for df in (edges, docs):
        scores = []
        for held, texts, most in ((1 << 30, 1 << 30, 1 << 30), (4096, 1000, 1 << 30), (4096, 1000, 0)):
            monkeypatch.setattr(lm, "FILTER_BYTES", held)
            monkeypatch.setattr(lm, "ROUND_BYTES", texts)
            monkeypatch.setattr(lm, "MOST_BROADCAST", most)
            table, model = lm.train(df)
            scores.append(sets((r.doc_id, r.n_known, round(r.base_score, 6), round(r.score, 6)) for r in lm.score_texts(df, table, model).collect()))
            if most and texts == 1000:
                assert len(model.parts.held) > 1
                assert np.mean(model.parts.levels(np.random.default_rng(6).integers(0, 1 << 63, 20_000, dtype=np.uint64)) > 0) < 0.08
        assert model.parts is None and scores[0] == scores[1] == scores[2]


def test_a_round_holds_one_batch_of_its_size(spark, monkeypatch):
    monkeypatch.setattr(lm, "ROUND_BYTES", 1000)
    asked = []

    class Parts:
        def levels(self, keys):
            asked.append(len(keys))
            return np.ones(len(keys), np.int8)

    class Model:
        tokens = vocabulary = n_slices = 1
        known, log_probabilities = lm.Model.known, lm.Model.log_probabilities
        keys, counts = np.zeros(0, np.uint64), np.zeros(0, np.int64)

    ddl = lm._SENT.format(id_type="long")
    batch = pa.RecordBatch.from_arrays([pa.array([1, 2]), pa.array(["a b " * 100, "c d " * 145])], names=["doc_id", "text"])
    out = list(lm._score(type("Held", (), {"value": Model()}), Parts(), to_arrow_schema(T._parse_datatype_string(ddl)))(iter([batch] * 3)))
    assert len(asked) == 3 and max(asked) <= 1000 and sum(b.num_rows for b in out if b["kind"][0].as_py() == lm.DOCUMENT) == 6


def test_levels_do_not_depend_on_how_many_are_probed_at_once(monkeypatch):
    keys = common.mixed(np.arange(5000, dtype=np.uint64))
    filter_ = bloom.SlicedFilter.of([(0, bloom.mark_slice(lm.level_keys(keys[:3000], np.arange(1, 3001))).tobytes())], 1)
    want = lm.levels_found(filter_, keys)
    monkeypatch.setattr(lm, "PROBED", 700)
    assert (lm.levels_found(filter_, keys) == want).all() and (want[:3000] >= lm.levels_of(np.arange(1, 3001))).all()


def test_score_against_exact_counts(spark, docs):
    """The smoothed score with true counts in place of the filter's: the filter is off by its quantised levels and rare false hits alone."""
    rows = [(r.doc_id, r.text) for r in docs.collect()]
    tokens = lambda t: [*WORD.findall(low(t)), None]
    singles, pairs = collections.Counter(), collections.Counter()
    for _, t in rows:
        w = tokens(t)
        singles.update(w)
        pairs.update(zip(["<start>", *w], w, strict=False))
    n, v = sum(singles.values()), len(singles)
    middle = lambda c: 0 if not c else 1 if c == 1 else 1.5 * 2 ** (c.bit_length() - 1)
    want = {}
    for d, t in rows:
        total, before = 0.0, "<start>"
        for w in tokens(t):
            context = 0 if before == "<start>" else middle(singles[before])
            seen = min(middle(pairs[before, w]) if context else 0, context)
            total += math.log10((seen + lm.SMOOTHING * (middle(singles[w]) + 1) / (n + v + 1)) / (context + lm.SMOOTHING))
            before = w
        want[d] = total
    table, model = lm.train(docs)
    got = {r.doc_id: r.score for r in lm.score_texts(docs, table, model).collect()}
    off = [abs(got[d] - want[d]) / abs(want[d]) for d in want]
    assert np.mean(off) < 0.03 and np.max(off) < 0.3


# ---- 8 ----
def test_quality(spark, edges, empty, docs):
    for df in (edges, docs):
        want = []
        for r in df.collect():
            t = r.text or ""
            w = WORD.findall(t)
            lines = [x for x in t.split("\n") if WORD.search(x)]
            c = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
            cover = {i + k for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for k in range(3)}
            want.append((r.doc_id, len(w), sum(map(len, w)), sum(x in "#*$%&|<>" for x in t), len(lines) - len(set(lines)), len(cover), len(w) < 50 or 100 * len(cover) > 50 * len(w)))
        got = quality.judge(df).collect()
        assert sets((r.doc_id, r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words, r.base_failed) for r in got) == sets(want)
        assert all(not r.kept for r in got if r.base_failed)
    assert quality.judge(empty).count() == 0


def brute_verdicts(rows):
    """doc_id to (base_failed, kept, distances) of (doc_id, lang, text)."""
    kinds = [re.compile(p) for p in ("[a-z]", "[A-Z]", r"[\x20\x09-\x0d]", "[0-9]", r"[!-/:-@\[-`{-~]")]
    hists = []
    for _, lang, t in rows:
        t, w = t or "", WORD.findall(t or "")
        classes, commons = [0] * 7, [0] * (len(quality.COMMON_WORDS) + 1)
        for c in t:
            k = next((k for k, p in enumerate(kinds) if p.match(c)), 5 if unicodedata.category(c)[0] == "L" else 6)
            classes[k] += 1
        for x in w:
            low_x = x.lower()
            known = low_x in quality.COMMON_WORDS and x in (low_x, low_x.capitalize(), low_x.upper())
            commons[quality.COMMON_WORDS.index(low_x) if known else -1] += 1
        c = collections.Counter(tuple(w[i : i + 3]) for i in range(len(w) - 2))
        cover = {i + k for i in range(len(w) - 2) if c[tuple(w[i : i + 3])] > 1 for k in range(3)}
        hists.append((lang, len(w), len(w) < 50 or 100 * len(cover) > 50 * len(w), np.array(classes, float), np.array(commons, float)))
    refs = collections.defaultdict(lambda: [0, 0, 0])
    for lang, n, _, a, b in hists:
        refs[lang] = [refs[lang][0] + n, refs[lang][1] + a, refs[lang][2] + b]
    out = collections.Counter()
    for (d, *_), (lang, n, failed, a, b) in zip(rows, hists, strict=True):
        total, ra, rb = refs[lang]
        near = True
        if n >= quality.MIN_JUDGED and total - n >= quality.MIN_REFERENCE:
            near = brute_js(a, ra) <= quality.MOST_CLASS_DISTANCE and brute_js(b, rb) <= quality.MOST_WORD_DISTANCE
        out[d, failed, not failed and near] += 1
    return out


def brute_js(a, b):
    if not sum(a) or not sum(b):
        return 0.0
    p, q = np.array(a) / sum(a), np.array(b) / sum(b)
    m = (p + q) / 2
    kl = lambda x: sum(u * math.log2(u / v) for u, v in zip(x, m, strict=True) if u)
    return math.sqrt(max(0.0, (kl(p) + kl(q)) / 2))


def test_quality_verdicts(spark, edges, docs, monkeypatch):
    some = 0
    for df in (edges, docs):
        rows = [(r.doc_id, r.lang, r.text) for r in df.collect()]
        want = brute_verdicts(rows)
        for most in (50_000, 0):
            monkeypatch.setattr(quality, "MOST_BROADCAST", most)
            assert sets((r.doc_id, r.base_failed, r.kept) for r in quality.judge(df).collect()) == want
        some += sum(n for (_, failed, kept), n in want.items() if not failed and not kept)
    assert some  # the divergence does drop documents here


def test_a_language_of_one_document_is_not_its_own_reference(spark):
    got = quality.judge(spark.createDataFrame([(1, " ".join(f"{k}#{k * 7}" for k in range(200)), "xx")], "doc_id long, text string, lang string")).first()
    assert got.kept and got.class_distance is None


def test_js_distance(spark):
    rows = [([1, 3, 0], [2, 2, 4]), ([5, 0, 0], [0, 0, 9]), ([2, 2, 2], [4, 4, 4]), ([0, 0, 0], [1, 1, 1])]
    got = spark.createDataFrame(rows, "a array<long>, b array<long>").select(quality.js_distance(F.col("a"), F.col("b")).alias("d")).collect()

    def js(a, b):
        if not sum(a) or not sum(b):
            return 0.0
        p, q = np.array(a) / sum(a), np.array(b) / sum(b)
        m = (p + q) / 2
        kl = lambda x: sum(u * math.log2(u / v) for u, v in zip(x, m, strict=True) if u)
        return math.sqrt((kl(p) + kl(q)) / 2)

    assert np.allclose([r.d for r in got], [js(*r) for r in rows])


# ---- 9 ----
def test_token_files(spark, edges, empty, docs):
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library = Tokenizer.from_file(path)
    for df in (edges, docs):
        manifest, dictionary = token_store.write_tokens(df, path)
        got = token_store.read_digests(manifest, dictionary, "long").collect()
        ids = lambda t: np.array([*library.encode(t or "", add_special_tokens=False).ids, 2], "<u4")
        rows = sorted(((r.doc_id is not None, r.doc_id or 0, r.text is not None, r.text or "") for r in df.collect()))
        want, start = [], 0
        for has, d, _, t in rows:
            x = ids(t)
            want.append((d if has else None, start, len(x), zlib.crc32(x.tobytes())))
            start += len(x)
        assert sorted(map(tuple, got), key=lambda r: r[1]) == want
        one = manifest.orderBy("part").first()
        k = one.n_docs // 2
        assert token_store.read_document(spark, manifest, dictionary, one.file, k).tolist() == ids(rows[k][3]).tolist()
    manifest, dictionary = token_store.write_tokens(empty, path)
    assert token_store.read_digests(manifest, dictionary, "long").count() == 0
    with pytest.raises(ValueError):
        token_store.FileReader(one.file, b"another dictionary")


def test_words_encode_as_the_library_on_all_documents():
    from tokenizers import Tokenizer

    path = _tokenizer_assets.path("word_bpe_49k.json")
    library, own = Tokenizer.from_file(path), token_store.WordEncoder(path)
    texts = [t or "" for t in pq.read_table("/root/testdata/sf0.1/documents.parquet")["text"].to_pylist()]
    for at in range(0, len(texts), 1000):
        part = texts[at : at + 1000]
        got = own.encode([t.encode() for t in part])
        want = [np.array([*e.ids, token_store.END_ID], own.kind).tobytes() for e in library.encode_batch(part, add_special_tokens=False)]
        assert got == want


def test_words_are_remembered_in_arrays_and_forgotten(monkeypatch):
    path = _tokenizer_assets.path("word_bpe_49k.json")
    texts = pq.read_table("/root/testdata/sf0.001/documents.parquet")["text"].combine_chunks()
    texts = pa.concat_arrays([pa.array([None, " \n", "x", "\u00e9\u00e9 \u4e2d x<|endoftext|>"], texts.type), texts])
    want = token_store.WordEncoder(path).encode([(t or "").encode() for t in texts.to_pylist()])
    monkeypatch.setattr(token_store, "ENCODED_BYTES", 20_000)
    monkeypatch.setattr(token_store, "PLACED", 100)
    monkeypatch.setattr(token_store, "REMEMBERED", 2000)
    small = token_store.WordEncoder(path)
    assert small.encode(texts.cast(pa.large_binary())) == want and small.blocks > 5
    assert len(small.words) == len(small.size) == len(small.met) <= 2000 and small.size.sum() == len(small.ids)


# ---- 10 ----
def test_token_counts(spark, edges, empty):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    want = sets((d, len((t or "").encode()), len(library.encode(t or ""))) for d, t, *_ in edge_rows())
    for chunk in (token_count.CHUNK, 50, 7):
        got = token_count.count_tokens(edges.withColumn("_text_hash", F.lit("own")), path, chunk=chunk)
        assert got.columns == [*edges.columns, "_text_hash", "n_bytes", "n_tokens"]
        assert sets((r.doc_id, r.n_bytes, r.n_tokens) for r in got.collect()) == want
    assert token_count.count_tokens(empty, path).count() == token_count.count_tokens(empty, path, chunk=1).count() == 0


def test_transducer_counts_as_the_library_on_all_documents(monkeypatch):
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    texts = [t or "" for t in pq.read_table("/root/testdata/sf0.1/documents.parquet")["text"].to_pylist()]
    machine = token_count.Transducer(path)
    assert list(map(machine.count, texts)) == list(map(len, library.encode(texts)))
    # few states and segments may be remembered: counts stay the same, and text runs symbol by symbol
    monkeypatch.setattr(token_count, "REMEMBERED", 50)
    monkeypatch.setattr(token_count, "SEGMENTS", 0)
    small = token_count.Transducer(path)
    for t in texts[:40]:
        state, n = small.run(small.start, small.symbols(t))
        assert n == len(library.encode(t)) and len(small.states) <= 50


def test_chunk_maps_compose():
    path = _tokenizer_assets.path("piece_bpe_32k.model")
    library = sentencepiece.SentencePieceProcessor(model_file=path)
    machine = token_count.Transducer(path)
    rng = random.Random(9)
    parts = ["a", "the", " ", "  ", "\n", "▁", "é", "x", ".", "日", "\t", "<s>", "</s>", "<unk>", "\x00", "ing", "🙂", "\r", "      "]
    for _ in range(1500):
        t = "".join(rng.choice(parts) for _ in range(rng.randint(0, 14)))
        want, symbols = len(library.encode(t)), machine.symbols(t)
        assert machine.count(t) == want, t
        for chunk in (1, 2, 3, 7):
            maps = [machine.summary(symbols[k : k + chunk]) for k in range(0, len(symbols), chunk)]
            assert machine.emitted(machine.scan(maps)) == want, t
            if len(maps) > 2:
                left = machine.compose(machine.compose(maps[0], maps[1]), maps[2])
                assert left == machine.compose(maps[0], machine.compose(maps[1], maps[2]))
            for entry in ("the", "x a", " "):  # a map does to any state what its chunk does
                state, n = machine.run(machine.start, entry)
                after, more = machine.run(state, symbols[:chunk])
                m = maps[0] if maps else machine.summary("")
                at, count = machine.run(state, m.head)
                if m.rest:
                    count += m.rest[1]
                    assert m.rest[0] == (after.recent, after.places)
                assert count == more


# ---- pipeline ----
def test_pipeline(spark, sf, docs):
    import corpus_pipeline as cp

    assert len(cp.STAGES) == 5
    df, seen = docs, []
    for name, stage in cp.STAGES:
        df = stage(spark, df, sf).cache()
        seen.append(df)
    toxic_free, unique, clean, mixed, placed = seen
    assert all(x.columns == docs.columns for x in seen[:4])
    scored = {r.doc_id: r.predicted for r in toxicity.score_toxicity(docs, spark.read.parquet(f"{sf}/labels.parquet")).collect()}
    assert {r.doc_id for r in toxic_free.collect()} == {d for d, p in scored.items() if not p}
    prints = {r.doc_id: brute_fingerprint(r.text) for r in toxic_free.collect()}
    root = brute_groups(prints.values())
    first = {}
    for d in sorted(prints):
        first.setdefault(root[prints[d]], d)
    assert {r.doc_id for r in unique.collect()} == set(first.values())
    bench = [(r.item_id, r.text) for r in spark.read.parquet(f"{sf}/benchmark.parquet").collect()]
    hits = brute_contamination([(r.doc_id, r.text) for r in unique.collect()], bench)
    assert {r.doc_id for r in clean.collect()} == {d for d, n, h, _ in hits if not (h and 20 * h >= n)}
    copies = {r.doc_id: r.copies for r in mixing.mix_plan(clean).collect()}
    assert collections.Counter(r.doc_id for r in mixed.collect()) == {d: c for d, c in copies.items() if c}
    assert sets((r.doc_id, r.shard) for r in placed.collect()) == sets((r.doc_id, jump(r.doc_id, 8)) for r in mixed.collect())
    assert cp.run(spark, sf).count() == placed.count()


@pytest.mark.parametrize("rows", ["none", "edges"])
def test_pipeline_on_edge_cases(spark, edges, empty, tmp_path, rows):
    import corpus_pipeline as cp

    docs = (empty if rows == "none" else edges).withColumn("row", F.lit("own"))
    docs.write.parquet(str(tmp_path / "documents.parquet"))
    labels = [] if rows == "none" else [(i, 1, int(i == 3)) for i in range(12)] + [(None, 1, 1), (2, None, None)]
    spark.createDataFrame(labels, "doc_id long, quality int, toxic int").write.parquet(str(tmp_path / "labels.parquet"))
    spark.createDataFrame([], "item_id long, text string").write.parquet(str(tmp_path / "benchmark.parquet"))
    out = cp.run(spark, str(tmp_path))
    assert set(out.columns) == {*docs.columns, "grown_shard"}
    got = out.collect()
    assert not got if rows == "none" else got and all(r.row == "own" and 0 <= r.shard < 8 for r in got)
