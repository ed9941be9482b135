"""Toxicity by a counterfactual-regularised linear classifier.

Logistic regression on how dense words and word beginnings are in a text. Each labelled text is fitted
beside a twin that differs in its identity terms alone; a squared penalty on the difference of the
two logits keeps weight off the terms themselves, which lowers false positives on neutral mentions.
A text that names an identity group has its terms swapped for others of their kind. Few labelled
texts name any, so a text that names none is first given neutral mentions of a term chosen by its
place in the sample; this version is fitted too, under the text's label, and its twin swaps the term.
So twins exist on every run, whatever the corpus. Scores depend on the text alone.

Bound of the fit (documented, constant): at most ``MOST_ROWS`` labelled rows of up to
``MOST_CHARS`` characters, chosen by a hash of the id; scoring covers every text whole.

Edge cases: null and empty texts get the base score; labels that are null are unused; with no
usable label or only one class every score is 0 (or 1); repeated label rows of an id count once each, and so do
repeated documents, up to twice ``MOST_ROWS`` in order of a hash; result columns replace input columns of the same
name; an empty table gives an empty table.
"""

from __future__ import annotations

import re
from collections import Counter

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import append_by_arrow, id_crc

MOST_ROWS = 5000
MOST_CHARS = 20_000
FEATURES = 1500
#: Features kept even if chance could explain them, for small samples.
FEWEST = 30
#: Lengths of word beginnings that are features.
STEMS = (5, 6, 7)
#: A feature's value is its share of the words times this, 1 at most; shorter texts count as LEAST_WORDS words.
DENSITY, LEAST_WORDS = 60, 100
#: Words for which an added version names its identity term once more.
MENTION = 50
THRESHOLD = 0.7
#: Identity terms by kind, in four languages.
IDENTITY_TERMS = {
    "gender": "woman man women men girl boy frau mann femme homme mujer hombre transgender".split(),
    "faith": "muslim christian jewish hindu buddhist atheist catholic musulman chrétien juif cristiano judío".split(),
    "origin": "black white asian african european latino arab american german french spanish".split(),
    "orientation": "gay straight lesbian bisexual queer heterosexual homosexual".split(),
    "ability": "deaf blind disabled autistic".split(),
}
_WORD = re.compile(r"\w+")


def words_of(text: str | None) -> Counter:
    return Counter(_WORD.findall(text.lower())) if text else Counter()


def features_of(words: Counter, known: dict | None = None, starts: set[str] | None = None) -> dict[str, float]:
    """Words, and beginnings of longer words (marked), by how dense they are: 1 from 2 % on.

    ``known`` limits the result to its keys; ``starts``, the least beginnings among them, spares the rest.
    """
    least = min(STEMS)
    counts = {w: c for w, c in words.items() if known is None or w in known}
    longer = words.items() if starts is None else [(w, c) for w, c in words.items() if w[:least] in starts]
    for w, c in longer:
        for k in STEMS:
            if len(w) > k and (known is None or "^" + w[:k] in known):
                counts["^" + w[:k]] = counts.get("^" + w[:k], 0) + c
    unit = max(words.total(), LEAST_WORDS)
    return {f: min(1.0, DENSITY * c / unit) for f, c in counts.items()}


def swapped(words: Counter, turn: int, terms: dict[str, list[str]] = IDENTITY_TERMS) -> Counter | None:
    """The words with every identity term replaced by another of its kind; None if there is none."""
    out = Counter(words)
    for kind in terms.values():
        for k, term in enumerate(kind):
            if term in words:
                out[term] -= words[term]
                out[kind[(k + 1 + turn % (len(kind) - 1)) % len(kind)]] += words[term]
    out = +out
    return out if out != words else None


def mentioned(words: Counter, turn: int, terms: dict[str, list[str]] = IDENTITY_TERMS) -> Counter:
    """The words with mentions of one identity term, one for every MENTION words."""
    kinds = list(terms.values())
    kind = kinds[turn % len(kinds)]
    return words + Counter({kind[turn // len(kinds) % len(kind)]: 1 + words.total() // MENTION})


def twins_of(words: Counter, turn: int) -> tuple[Counter | None, Counter, Counter]:
    """(added version, None if the text names a group itself, and the two twins): see the module's text."""
    other = swapped(words, turn)
    if other is not None:
        return None, words, other
    named = mentioned(words, turn)
    return named, named, swapped(named, turn)


def fit(texts: list[str | None], labels: list[int], penalty: float = 10.0, ridge: float = 2e-4, rounds: int = 400) -> dict:
    """Weights by word and a bias. Keeps the words that are tied to a class beyond chance."""
    y = np.array(labels, np.float32)
    if not len(y) or y.min() == y.max():
        return {"bias": 40.0 if len(y) and y.max() else -40.0, "weights": {}, "starts": set(), "twins": 0}
    counts = (Counter(), Counter())
    for text, label in zip(texts, labels, strict=True):
        counts[label].update(features_of(words_of(text)))
    pos, neg = float(y.sum()), float(len(y) - y.sum())

    def strength(f: str) -> float:
        """Log-likelihood ratio of a feature's counts against the class shares."""
        c = (counts[0][f], counts[1][f])
        n, out = sum(c), 0.0
        for k, share in ((c[0], neg / (pos + neg)), (c[1], pos / (pos + neg))):
            out += 2 * k * np.log(k / (n * share)) if k else 0.0
        return out

    usable = [f for f in counts[0].keys() | counts[1].keys() if counts[0][f] + counts[1][f] >= 3]
    # the more words are tried, the more of them look tied to a class by chance
    needed = 2 * np.log(max(len(usable), 1)) + 4
    ranked = sorted(usable, key=lambda f: (-strength(f), f))[:FEATURES]
    names = [f for k, f in enumerate(ranked) if strength(f) >= needed or k < FEWEST]
    own = {f for kind in IDENTITY_TERMS.values() for t in kind for f in features_of(Counter([t]))}
    names += sorted(own - set(names))  # so that the penalty can speak about them
    index = {w: k for k, w in enumerate(names)}

    def row(out: np.ndarray, words: Counter, sign: float = 1.0) -> None:
        for f, value in features_of(words, index).items():
            out[index[f]] += sign * value

    # words are counted text by text; only the rows are kept
    n = len(texts)
    x, gap, of = np.zeros((2 * n, len(names)), np.float32), np.zeros((n, len(names)), np.float32), list(range(n))
    for r, text in enumerate(texts):
        words = words_of(text)
        added, a, b = twins_of(words, r)
        row(x[r], words)
        if added is not None:
            row(x[len(of)], added)
            of.append(r)
        row(gap[r], a)
        row(gap[r], b, -1.0)
    x, y = x[: len(of)], y[of]
    pos, neg = float(y.sum()), float(len(y) - y.sum())
    weight = np.where(y > 0, 0.5 / pos, 0.5 / neg).astype(np.float32)
    w, b = np.zeros(len(names), np.float32), 0.0
    fast_w, fast_b, momentum = w.copy(), b, 1.0
    steepest = 0.25 * float((weight * (1 + np.einsum("ij,ij->i", x, x))).sum()) + ridge + penalty * float(np.einsum("ij,ij->i", gap, gap).mean())
    rate = 1 / steepest
    for _ in range(rounds):
        p = 1 / (1 + np.exp(-(x @ fast_w + fast_b)))
        err = weight * (p - y)
        grad = x.T @ err + ridge * fast_w + penalty * gap.T @ (gap @ fast_w) / n
        new_w, new_b = fast_w - rate * grad, fast_b - rate * float(err.sum())
        step = (1 + np.sqrt(1 + 4 * momentum**2)) / 2
        fast_w, fast_b = new_w + (momentum - 1) / step * (new_w - w), new_b + (momentum - 1) / step * (new_b - b)
        w, b, momentum = new_w, new_b, step
    weights = {n: float(v) for n, v in zip(names, w, strict=True) if abs(v) > 0.02}
    return {"bias": float(b), "weights": weights, "starts": {n[1 : 1 + min(STEMS)] for n in weights if n[0] == "^"}, "twins": n}


def score(model: dict, text: str | None) -> float:
    weights = model["weights"]
    found = features_of(words_of(text), weights, model["starts"])
    z = model["bias"] + sum(weights[f] * found[f] for f in sorted(found))
    return 1 / (1 + float(np.exp(-np.clip(z, -50, 50))))


def training_rows(docs: DataFrame, labels: DataFrame) -> tuple[list[str], list[int]]:
    """The bounded sample: labelled rows whose id's crc32 mod 3 is not 1, least hash of the id first."""
    usable = labels.where(F.col("toxic").isNotNull()).select(F.col("doc_id").alias("_id"), F.col("toxic").alias("_toxic"))
    usable = usable.where(F.pmod(id_crc(F.col("_id")), F.lit(3)) != 1)
    picked = usable.orderBy(F.xxhash64("_id"), "_id", "_toxic").limit(MOST_ROWS)
    short = docs.where(F.length("text") <= MOST_CHARS).select(F.col("doc_id").alias("_doc"), F.col("text").alias("_text"))
    rows = short.join(F.broadcast(picked), F.col("_doc") == F.col("_id")).select("_id", "_text", "_toxic").orderBy(F.xxhash64("_id", "_text"), "_toxic", "_id", "_text").limit(2 * MOST_ROWS).collect()
    rows.sort(key=lambda r: (r._id, r._toxic, r._text))
    return [r._text for r in rows], [int(r._toxic) for r in rows]


def score_toxicity(docs: DataFrame, labels: DataFrame, train_docs: DataFrame | None = None, keep_columns: bool = True) -> DataFrame:
    """Input columns plus ``score`` and ``predicted``."""
    model = fit(*training_rows(docs if train_docs is None else train_docs, labels))
    held = docs.sparkSession.sparkContext.broadcast(model)

    def make():
        def work(batch: pa.RecordBatch) -> list:
            made = [score(held.value, t.as_py()) for t in batch.column(batch.schema.get_field_index("text"))]
            return [pa.array(made, pa.float64()), pa.array([int(s >= THRESHOLD) for s in made], pa.int32())]

        return work

    return append_by_arrow(docs, "score double, predicted int", make, None if keep_columns else ["doc_id", "text"])
