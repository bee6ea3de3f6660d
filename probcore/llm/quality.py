"""Quality rules: base counts and a hashed n-gram log-likelihood ratio.

Words and punctuation runs of a text, alone and in pairs, are hashed into a
fixed number of buckets. Two multinomials over the buckets are learnt, one from
trusted documents and one from all documents; a text scores the mean over its
n-grams of log p_trusted - log p_corpus and is kept from a fixed score up.

The corpus multinomial counts every document. The trusted one is learnt from a
bounded sample of labelled documents, the TARGET_DOCS good ones of smallest
hash. Only bucket totals leave the executors. All of it is DataFrame functions.

Defined results: a null text has no words; a text without n-grams scores 0; a
text under MIN_WORDS words fails the base rules; without trusted documents all
scores are 0; repeated rows each get their own result; other columns are ignored.
"""

from __future__ import annotations

import json
import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

BLANKS = r"[\x20\x09-\x0D]+"
SYMBOLS = r"[^#*$%&|<>]+"
MIN_WORDS = 50
REPEATED_SHARE = 50

BUCKETS = 10_000
TARGET_DOCS = 4_096
#: Added to every bucket, as a share of the mean bucket total.
SMOOTHING = 0.1
#: Documents whose mean log ratio is lower are rejected.
THRESHOLD = -0.35


def let(value: Column, body) -> Column:
    """`body` of a value that is computed once a row."""
    return F.element_at(F.transform(F.array(value), body), 1)


def words_of(text: Column) -> Column:
    return F.filter(F.split(F.coalesce(text, F.lit("")), BLANKS, -1), lambda w: w != "")


def repeated_words(words: Column) -> Column:
    """How many words lie in a 3-word window that occurs twice or more.

    Each window becomes one number, its hash above its place; after a sort of
    the numbers equal windows are neighbours, which keeps the work n log n.
    """
    n = F.size(words)
    bits = F.when(n < (1 << 24), F.lit(24)).otherwise(F.lit(31))
    low = F.when(n < (1 << 24), F.lit((1 << 24) - 1).cast("bigint")).otherwise(F.lit((1 << 31) - 1).cast("bigint"))
    at = lambda x: x.bitwiseAND(low).cast("int")
    hash_of = lambda x: F.call_function("shiftright", x, bits)

    def covered(packed: Column) -> Column:
        def alike(j: Column) -> Column:
            a, b = F.get(packed, j), F.get(packed, j + 1)
            return (hash_of(a) == hash_of(b)) & (F.slice(words, at(a), 3) == F.slice(words, at(b), 3))

        def union(twins: Column) -> Column:
            places = F.flatten(F.transform(twins, lambda j: F.array(at(F.get(packed, j)), at(F.get(packed, j + 1)))))
            return let(places, lambda h: F.size(F.array_union(F.array_union(h, F.transform(h, lambda x: x + 1)), F.transform(h, lambda x: x + 2))))

        return let(F.filter(F.sequence(F.lit(0), F.size(packed) - 2), alike), lambda t: F.when(F.size(t) == 0, F.lit(0)).otherwise(union(t)))

    window = lambda i: F.xxhash64(F.get(words, i - 1), F.get(words, i), F.get(words, i + 1))
    packed = F.sort_array(F.transform(F.sequence(F.lit(1), n - 2), lambda i: window(i).bitwiseAND(F.bitwise_not(low)).bitwiseOR(i.cast("bigint"))))
    return F.when(n < 4, F.lit(0)).otherwise(let(packed, covered))


def base_counts(docs: DataFrame) -> DataFrame:
    """doc_id, text and the base counts of every row."""
    text = F.coalesce(F.col("text"), F.lit(""))
    lines = F.filter(F.split(text, "\n", -1), lambda x: F.length(F.regexp_replace(x, BLANKS, "")) > 0)
    n_dup_lines = let(lines, lambda x: F.size(x) - F.size(F.array_distinct(x)))
    all_counts = let(words_of(text), lambda w: F.struct(
        F.size(w).cast("bigint").alias("n_words"),
        F.length(F.regexp_replace(text, BLANKS, "")).cast("bigint").alias("word_chars"),
        repeated_words(w).cast("bigint").alias("n_repeat_words")))
    return docs.select("doc_id", "text", all_counts.alias("c"), F.length(F.regexp_replace(text, SYMBOLS, "")).cast("bigint").alias("n_symbols"),
                       n_dup_lines.cast("bigint").alias("n_dup_lines")).select(
        "doc_id", "text", "c.n_words", "c.word_chars", "n_symbols", "n_dup_lines", "c.n_repeat_words").withColumn(
        "base_failed", (F.col("n_words") < MIN_WORDS) | (100 * F.col("n_repeat_words") > REPEATED_SHARE * F.col("n_words")))


def pieces(text: Column) -> Column:
    """Runs of letters and digits and runs of other visible characters, in lower case."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"[\p{L}\p{N}]+|[^\p{L}\p{N}\s]+"), F.lit(0))


def buckets_of(text: Column, buckets: int = BUCKETS) -> Column:
    """The bucket of every single piece and of every pair of neighbours."""
    m = F.lit(buckets).cast("bigint")

    def both(p: Column) -> Column:
        one = F.transform(p, lambda x: F.pmod(F.xxhash64(x), m).cast("int"))
        two = F.transform(F.sequence(F.lit(1), F.size(p) - 1), lambda i: F.pmod(F.xxhash64(F.get(p, i - 1), F.get(p, i)), m).cast("int"))
        return F.when(F.size(p) > 1, F.concat(one, two)).otherwise(one)

    return let(pieces(text), both)


def trusted_ids(labels: DataFrame, limit: int = TARGET_DOCS) -> DataFrame:
    """At most `limit` ids of documents labelled good and not toxic, those of smallest hash."""
    good = labels.where((F.col("quality") == 1) & (F.coalesce(F.col("toxic"), F.lit(0)) == 0) & F.col("doc_id").isNotNull())
    return good.select("doc_id").distinct().orderBy(F.xxhash64("doc_id"), "doc_id").limit(limit)


def log_ratios(docs: DataFrame, trusted: DataFrame, buckets: int = BUCKETS, smoothing: float = SMOOTHING) -> list[float]:
    """log p_trusted - log p_corpus of each bucket; what is collected has `buckets` rows at most."""
    grams = docs.select("doc_id", F.explode(buckets_of(F.col("text"), buckets)).alias("bucket"))
    marked = grams.join(F.broadcast(trusted.withColumn("good", F.lit(1))), "doc_id", "left")
    totals = marked.groupBy("bucket").agg(F.count("*").alias("n"), F.count("good").alias("good")).collect()
    raw, good = [0] * buckets, [0] * buckets
    for r in totals:
        raw[r["bucket"]], good[r["bucket"]] = r["n"], r["good"]
    if not sum(good):
        return [0.0] * buckets
    def logs(c: list[int]) -> list[float]:
        add = smoothing * sum(c) / buckets
        return [math.log((x + add) / (sum(c) * (1 + smoothing))) for x in c]
    return [g - r for g, r in zip(logs(good), logs(raw), strict=True)]


def score(text: Column, ratios: list[float]) -> Column:
    table = F.from_json(F.lit(json.dumps(ratios)), "array<double>")
    return let(buckets_of(text, len(ratios)), lambda b: F.when(F.size(b) == 0, F.lit(0.0)).otherwise(
        F.aggregate(b, F.lit(0.0), lambda s, x: s + F.get(table, x)) / F.size(b)))


def judge(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The base counts, score and verdict of every row."""
    ratios = log_ratios(docs, trusted_ids(labels))
    scored = base_counts(docs).withColumn("score", score(F.col("text"), ratios))
    return scored.withColumn("kept", ~F.col("base_failed") & (F.col("score") >= threshold)).drop("text")


def keep_good(docs: DataFrame, labels: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """The rows of `docs` that pass, with all their columns unchanged."""
    ratios = log_ratios(docs, trusted_ids(labels))
    text = F.col("d.text")
    rows = docs.select(F.struct("*").alias("d")).withColumn("c", let(words_of(text), lambda w: F.struct(F.size(w).alias("n"), repeated_words(w).alias("r"))))
    fine = (F.col("c.n") >= MIN_WORDS) & (100 * F.col("c.r") <= REPEATED_SHARE * F.col("c.n"))
    return rows.where(fine).where(score(text, ratios) >= threshold).select("d.*")
