"""Benchmark decontamination by size-partitioned MinHash containment search.

A test item is a set of shingles of SHINGLE words, or of all its words where it has
fewer; documents are cut into shingles of every size that items have. Hashing orders its shingles,
and the smallest are its MinHash sketch. Items fall into partitions by size, and
each partition has one sketch length, the least for which a document that holds
THRESHOLD of an item's shingles must hold one of the sketch: more than the share
that may be missing, of the partition's largest size. So a long document is
probed with short sketches, without a Jaccard bound that its length would
swamp, and no contained item is missed. Each candidate pair is then verified by
exact containment over the shingles as text.

All of it is DataFrame functions. The sketches are broadcast only when their
number is under BROADCAST_ROWS; a larger index is joined by shuffling.

Defined results: null and empty texts hold nothing and are nobody's item; an item
without words is never found; repeated rows give repeated pairs only once per id;
other columns are ignored.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .quality import let
from .store import materialize

SHINGLE = 5
THRESHOLD = 0.8
BROADCAST_ROWS = 1_000_000


def words_of(text: Column) -> Column:
    """Runs of letters and digits, in lower case."""
    return F.regexp_extract_all(F.lower(F.coalesce(text, F.lit(""))), F.lit(r"[\p{L}\p{N}]+"), F.lit(0))


def _starts(words: Column, size: int | Column) -> Column:
    return F.when(F.size(words) >= size, F.sequence(F.lit(0), F.size(words) - size)).otherwise(F.array().cast("array<int>"))


def _hashes(words: Column, size: int) -> Column:
    return F.transform(_starts(words, size), lambda i: F.xxhash64(*[F.get(words, i + j) for j in range(size)]))


def shingle_hashes(text: Column, sizes=(SHINGLE,)) -> Column:
    return let(words_of(text), lambda w: F.array_distinct(F.concat(*[_hashes(w, n) for n in sizes])))


def shingles(text: Column, size: int | Column = SHINGLE) -> Column:
    return let(words_of(text), lambda w: F.array_distinct(F.transform(_starts(w, size), lambda i: F.array_join(F.slice(w, i + 1, size), " "))))


def with_size(items: DataFrame, size: int = SHINGLE) -> DataFrame:
    """(item_id, text, size): the words in a shingle of each item that has words."""
    return items.select("item_id", "text", F.least(F.size(words_of(F.col("text"))), F.lit(size)).alias("size")).where("size > 0")


def sizes_of(items: DataFrame, size: int = SHINGLE) -> list[int]:
    """The shingle sizes of the items, `size` values at most."""
    return sorted(r["size"] for r in with_size(items, size).select("size").distinct().collect())


def sketches(items: DataFrame, sizes: list[int], size: int = SHINGLE, threshold: float = THRESHOLD) -> DataFrame:
    """(item_id, h): the sketch of every item that has shingles.

    The partition of an item with n shingles holds the sizes up to the next power of two, u;
    the share that may be missing, (1 - threshold) * u, plus one is its sketch length.
    """
    own = F.lit(None).cast("array<bigint>")
    for n in sizes:
        own = F.when(F.col("size") == n, shingle_hashes(F.col("text"), (n,))).otherwise(own)
    each = with_size(items, size).select("item_id", F.array_sort(own).alias("hs")).where(F.size("hs") > 0)
    largest = F.pow(F.lit(2.0), F.ceil(F.log2(F.size("hs"))))
    length = (F.floor(largest * (1 - threshold) + 1e-9) + 1).cast("int")
    return each.select("item_id", F.explode(F.slice("hs", F.lit(1), length)).alias("h")).distinct()


def candidates(docs: DataFrame, items: DataFrame, size: int = SHINGLE, threshold: float = THRESHOLD) -> DataFrame:
    """Distinct (doc_id, item_id, text) of documents that hold a shingle of an item's sketch."""
    sizes = sizes_of(items, size) or [size]
    index = materialize(sketches(items, sizes, size, threshold), "sketch")
    small = index.count() <= BROADCAST_ROWS
    probes = docs.select("doc_id", "text", F.explode(shingle_hashes(F.col("text"), sizes)).alias("h"))
    hits = probes.join(F.broadcast(index) if small else index, "h")
    return hits.select("doc_id", "item_id", "text").distinct()


def verified(docs: DataFrame, items: DataFrame, size: int = SHINGLE, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, text, item_id, n_item, n_shared, containment of every pair at or over the threshold."""
    found = candidates(docs, items, size, threshold)
    sets = with_size(items, size).select("item_id", "size", shingles(F.col("text"), F.col("size")).alias("want"))
    pairs = found.join(sets, "item_id").withColumn("n_shared", F.size(F.array_intersect("want", shingles(F.col("text"), F.col("size")))).cast("bigint"))
    n = F.size("want").cast("bigint")
    return (pairs.select("doc_id", "text", "item_id", n.alias("n_item"), "n_shared", (F.col("n_shared") / n).alias("containment"))
            .where(F.col("n_shared") >= F.lit(threshold) * F.col("n_item")))


def contained(docs: DataFrame, items: DataFrame, size: int = SHINGLE, threshold: float = THRESHOLD) -> DataFrame:
    """doc_id, item_id, n_item, n_shared, containment of every pair at or over the threshold."""
    return verified(docs, items, size, threshold).drop("text").distinct()


def remove_contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The rows of `docs` whose text holds no item, with all their columns unchanged; a row is known by its id and text."""
    bad = materialize(verified(docs, items).select("doc_id", F.xxhash64("text").alias("blob")).distinct(), "contaminated")
    rows = docs.select(F.struct("*").alias("d"))
    same = rows["d.doc_id"].eqNullSafe(bad["doc_id"]) & (F.xxhash64(rows["d.text"]) == bad["blob"])
    return rows.join(bad, same, "left_anti").select("d.*")


def oracle_sql(size: int = SHINGLE, threshold: float = THRESHOLD) -> str:
    words = "regexp_extract_all(lower(coalesce(text, '')), '[\\p{L}\\p{N}]+')"
    gram = lambda n: " || ' ' || ".join(f"w[i+{j}]" for j in range(n))
    grams = lambda key, source, n, cond: f"""SELECT DISTINCT {key}, {n} AS size, {gram(n)} AS g FROM (SELECT {key}, w, unnest(range(1, len(w) - {n - 2})) AS i FROM {source} WHERE {cond})"""
    every = lambda key, source, cond: " UNION ALL ".join(grams(key, source, n, cond(n)) for n in range(1, size + 1))
    return f"""
    WITH iw AS (SELECT item_id, w, least(len(w), {size}) AS size FROM (SELECT item_id, {words} AS w FROM benchmark)),
    dw AS (SELECT doc_id, {words} AS w FROM documents),
    q AS ({every('item_id', 'iw', lambda n: f'size = {n}')}),
    d AS ({every('doc_id', 'dw', lambda n: f'len(w) >= {n} AND {n} IN (SELECT size FROM iw)')}),
    n AS (SELECT item_id, count(*) AS n_item FROM q GROUP BY item_id),
    s AS (SELECT doc_id, item_id, count(*) AS n_shared FROM d JOIN q USING (size, g) GROUP BY doc_id, item_id)
    SELECT doc_id, item_id, n_item, n_shared, n_shared / n_item AS containment FROM s JOIN n USING (item_id) WHERE n_shared >= {threshold} * n_item"""
