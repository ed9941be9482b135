"""Quality rules by distribution divergence, in DataFrame and SQL functions only.

Each document gets a histogram of character classes and one of common words. The reference of a
language is the sum of these histograms over all its documents. A document is dropped if a base
rule fails, or if it is long enough to judge and lies too far (Jensen-Shannon distance, base 2,
0 to 1) from its language's reference in either histogram. A reference of few words besides the
document's own judges nothing.

Texts are read once: a narrow table of counts is written to the shared folder, and references
and verdicts both come from it. All functions work within a row but for one small sum per language.
The references are written and counted; up to MOST_BROADCAST languages they are broadcast, so a
language of a third of all rows is no hot task, and beyond they join by a sort merge whose hot keys
Spark splits.

Edge cases: null and empty texts have no words and fail the base rule; a null language is a
language; a document with no common word at all is judged on characters only when its reference
has none either; common words count in lower case, capitalised or in capitals; an empty table gives
an empty table; result columns replace input columns.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import WORD_BREAK, with_results, without, written

#: Frequent function words of four languages.
COMMON_WORDS = (
    "the of and to in a is that for it with as was on are by be this "
    "der die und das den von zu mit sich ist nicht ein eine auf dem "
    "le la les et des du un une en que est pour dans qui pas sur "
    "el los las y se del al con por su lo como no más"
).split()
CLASSES = (r"[a-z]+", r"[A-Z]+", WORD_BREAK, r"[0-9]+", r"[!-/:-@\[-`{-~]+", r"\p{L}+")
SYMBOLS = r"[#*$%&|<>]+"
MIN_WORDS = 50
MOST_REPEATED = 50
#: Documents of fewer words are not judged by divergence: their histograms are too rough.
MIN_JUDGED = 80
#: References of fewer words besides the document's own judge nothing.
MIN_REFERENCE = 500
#: Languages up to which their references (about a kilobyte each) are broadcast.
MOST_BROADCAST = 50_000
MOST_CLASS_DISTANCE = 0.28
MOST_WORD_DISTANCE = 0.6


def class_counts(text: Column) -> list[Column]:
    """Counts of code points by class: each class is removed in turn, so most scans run over little text."""
    counts, rest = [], text
    for pattern in CLASSES:
        less = F.regexp_replace(rest, pattern, "")
        counts.append((F.length(rest) - F.length(less)).cast("long"))
        rest = less
    return [*counts, F.length(rest).cast("long")]


def repeated_window_words(df: DataFrame, words: str, out: str, span: int = 3) -> DataFrame:
    """Adds the number of words that lie in a window of ``span`` words found twice or more in the row.

    Windows are keyed by 64-bit hashes. Rows without any repeat stop after one hash set; the
    others sort (hash, position) pairs, so cost is n log n in the row's length.
    """
    w = F.col(words)
    keyed = df.withColumn("_keys", F.when(F.size(w) >= span, F.transform(
        F.sequence(F.lit(0), F.size(w) - span), lambda i: F.xxhash64(*[F.get(w, i + k) for k in range(span)])
    )).otherwise(F.array().cast("array<bigint>")))
    pairs = F.sort_array(F.transform("_keys", lambda h, i: F.struct(h.alias("h"), i.alias("i"))))
    sorted_ = keyed.withColumn("_pairs", F.when(F.size(F.array_distinct("_keys")) < F.size("_keys"), pairs))
    p = F.col("_pairs")
    twins = F.zip_with(
        F.slice(p, F.lit(1), F.size(p) - 1), F.slice(p, F.lit(2), F.size(p) - 1),
        lambda a, b: F.when(a["h"] == b["h"], F.array(a["i"], b["i"])).otherwise(F.array().cast("array<int>")),
    )
    covered = F.array_distinct(F.flatten(F.transform(F.array_distinct(F.flatten(twins)), lambda i: F.array(*[i + k for k in range(span)]))))
    return sorted_.withColumn(out, F.when(p.isNull(), F.lit(0)).otherwise(F.size(covered)).cast("long")).drop("_keys", "_pairs")


def profile(docs: DataFrame) -> DataFrame:
    """doc_id, lang, the base measures and both histograms of every document."""
    text = F.coalesce(F.col("text"), F.lit(""))
    base = docs.select("doc_id", "lang", text.alias("_text"))
    counted = base.withColumn("_classes", F.array(*class_counts(F.col("_text"))))
    bare = F.regexp_replace(F.regexp_replace(F.col("_text"), r"[A-Za-z]+", ""), WORD_BREAK, "")
    lines = F.filter(F.split("_text", "\n"), lambda x: F.length(F.trim(x, F.lit(" \t\x0b\x0c\r"))) > 0)
    parted = counted.select(
        "doc_id", "lang", "_classes", bare.alias("_bare"), lines.alias("_lines"),
        (F.length("_text") - F.element_at("_classes", 3)).cast("long").alias("word_chars"),
        F.array_remove(F.split("_text", WORD_BREAK), "").alias("_words"),
    )
    common = F.filter("_words", lambda x: x.isin(sorted({v for w in COMMON_WORDS for v in (w, w.capitalize(), w.upper())})))
    measured = parted.select(
        "doc_id", "lang", "_classes", "word_chars", "_words", F.size("_words").cast("long").alias("n_words"),
        (F.length("_bare") - F.length(F.regexp_replace("_bare", SYMBOLS, ""))).cast("long").alias("n_symbols"),
        (F.size("_lines") - F.size(F.array_distinct("_lines"))).cast("long").alias("n_dup_lines"),
        F.transform(common, lambda x: F.array_position(F.array(*map(F.lit, COMMON_WORDS)), F.lower(x)).cast("int")).alias("_common"),
    )
    repeats = repeated_window_words(measured, "_words", "n_repeat_words")
    found = F.col("_common")
    each = [F.size(found) - F.size(F.array_remove(found, F.lit(k + 1))) for k in range(len(COMMON_WORDS))]
    return repeats.select(
        "doc_id", "lang", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "_classes",
        F.array(*[x.cast("long") for x in each], F.col("n_words") - F.size(found)).alias("_commons"),
    )


def references(profiles: DataFrame) -> DataFrame:
    """One row per language: the summed histograms of all its documents."""
    total = lambda name, n: F.array(*[F.sum(F.element_at(name, i + 1)) for i in range(n)])
    return profiles.groupBy("lang").agg(
        total("_classes", len(CLASSES) + 1).alias("_ref_classes"), total("_commons", len(COMMON_WORDS) + 1).alias("_ref_commons"), F.sum("n_words").alias("_ref_words")
    )


def js_distance(counts: Column, reference: Column) -> Column:
    """Square root of the Jensen-Shannon divergence (base 2) of two count arrays; 0 if either is empty."""
    total = lambda a: F.aggregate(a, F.lit(0.0), lambda s, x: s + x)
    pairs = F.zip_with(counts, reference, lambda p, q: F.struct(p.cast("double").alias("p"), q.cast("double").alias("q")))
    # the totals are taken once, in the start value; an empty side makes every sum null
    start = F.struct(F.nullif(total(counts), F.lit(0.0)).alias("p"), F.nullif(total(reference), F.lit(0.0)).alias("q"), F.lit(0.0).alias("sum"))

    def add(s: Column, x: Column) -> Column:
        p, q = x["p"] / s["p"], x["q"] / s["q"]
        part = lambda v: F.when(v > 0, v * F.log2(2 * v / (p + q))).otherwise(0.0)
        return F.struct(s["p"].alias("p"), s["q"].alias("q"), (s["sum"] + (part(p) + part(q)) / 2).alias("sum"))

    return F.aggregate(pairs, start, add, lambda s: F.when(s["p"].isNotNull() & s["q"].isNotNull(), F.sqrt(F.greatest(F.lit(0.0), s["sum"]))).otherwise(0.0))


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, the base measures, both distances and the verdict ``kept``, for every document."""
    profiles = written(profile(docs))
    refs = written(references(profiles).withColumnRenamed("lang", "_lang"))
    if refs.count() <= MOST_BROADCAST:
        refs = F.broadcast(refs)
    judged = (F.col("n_words") >= MIN_JUDGED) & (F.col("_ref_words") - F.col("n_words") >= MIN_REFERENCE)
    measured = profiles.join(refs, F.col("lang").eqNullSafe(F.col("_lang"))).select(
        *[c for c in profiles.columns if c[0] != "_"],
        F.when(judged, js_distance(F.col("_classes"), F.col("_ref_classes"))).alias("class_distance"),
        F.when(judged, js_distance(F.col("_commons"), F.col("_ref_commons"))).alias("word_distance"),
    )
    failed = (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > MOST_REPEATED * F.col("n_words"))
    near = F.coalesce(F.col("class_distance") <= MOST_CLASS_DISTANCE, F.lit(True)) & F.coalesce(F.col("word_distance") <= MOST_WORD_DISTANCE, F.lit(True))
    return with_results(without(measured, ["base_failed"]), {"base_failed": failed, "kept": ~failed & near})
