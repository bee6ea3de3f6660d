"""Removal of 50-word passages that start in an earlier document, by difference-cover anchors.

In a difference cover D modulo a period v, any two places have a shift below v
that puts both on places of D. So if only the windows of w = 50 - v + 1 words
that start at cover places are hashed, every passage of 50 words that two
documents share holds an anchor window that is hashed in both. Anchors found in
two documents are extended: the 50-word windows around them, and no others, are
hashed and compared by the smallest document that holds them.

Anchors are about |D| / v of the words. Group sizes are counted by partial
aggregates and joined back, so a passage in a third of all documents never
meets in one task. Hashes have 64 bits.

Defined results: a null text has no words; doc_id names a document, so texts under
one doc_id are cut at each other's places too, as far as they reach; exact repeats
of a row get the row's result each; rows with a null doc_id lose nothing and
count for nobody; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .store import materialize

WINDOW = 50
#: A perfect difference set of six residues modulo 31.
PERIOD = 31
COVER = (1, 5, 11, 24, 25, 27)


def anchors(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(h, doc_id, place): hashes of the anchor windows of every text."""
    size = window - PERIOD + 1
    if size < 1:
        raise ValueError(f"a window needs at least {PERIOD} words")
    on = np.isin(np.arange(PERIOD), COVER)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for run in K.runs(batch.column("text")):
                words = K.words_of(run)
                codes = K.word_codes(run, words)
                left = np.repeat(words.count, words.count) - words.place
                at = np.flatnonzero((left >= size) & on[words.place % PERIOD] & (np.repeat(words.count, words.count) >= window))
                h = K.Stretches(codes).hash(at, at + size)
                yield pa.RecordBatch.from_arrays([pa.array(K.signed(h)), pa.array(ids[run.first + words.text[at]]), pa.array(words.place[at].astype(np.int32))], ["h", "doc_id", "place"])

    return docs.where("doc_id is not null").select("doc_id", "text").mapInArrow(kernel, "h long, doc_id long, place int")


def windows(docs: DataFrame, marks: DataFrame, window: int = WINDOW) -> DataFrame:
    """(h, doc_id, place): hashes of the windows that hold a marked anchor at a shift below the period."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            marked = batch.column("places")
            for run in K.runs(batch.column("text")):
                words = K.words_of(run)
                near = np.zeros(len(words.begin) + 1, np.int32)
                for i in range(len(run)):
                    a = marked[run.first + i].values.to_numpy(zero_copy_only=False).astype(np.int64)
                    a = a[a < words.count[i]]
                    first = words.first[i]
                    np.add.at(near, first + np.maximum(a - PERIOD + 1, 0), 1)
                    np.add.at(near, first + a + 1, -1)
                left = np.repeat(words.count, words.count) - words.place
                at = np.flatnonzero((np.cumsum(near[:-1]) > 0) & (left >= window))
                h = K.Stretches(K.word_codes(run, words)).hash(at, at + window)
                yield pa.RecordBatch.from_arrays([pa.array(K.signed(h)), pa.array(ids[run.first + words.text[at]]), pa.array(words.place[at].astype(np.int32))], ["h", "doc_id", "place"])

    joined = docs.select("doc_id", "text").join(marks, "doc_id")
    return joined.select("doc_id", "text", "places").mapInArrow(kernel, "h long, doc_id long, place int")


def repeated(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """(doc_id, places): first words of the windows that also start in a document of smaller id."""
    seen = anchors(docs, window)
    shared = materialize(seen.groupBy("h").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi").select("h"), "anchors")
    marks = materialize(seen.join(shared, "h", "left_semi").groupBy("doc_id").agg(F.collect_list("place").alias("places")), "marks")
    dense = materialize(windows(docs, marks, window), "windows")
    first = materialize(dense.groupBy("h").agg(F.min("doc_id").alias("lo"), F.max("doc_id").alias("hi")).where("lo < hi").select("h", "lo"), "firsts")
    later = dense.join(first, "h").where("doc_id > lo")
    return later.groupBy("doc_id").agg(F.collect_list("place").alias("places"))


def covered(run: K.Run, words: K.Words, places, window: int) -> np.ndarray:
    """Whether each word of a run lies in one of the windows that start at the given places of its text."""
    depth = np.zeros(len(words.begin) + 1, np.int32)
    for i in range(len(run)):
        a = places[run.first + i]
        if a.is_valid and len(a.values):
            at = np.unique(a.values.to_numpy(zero_copy_only=False)).astype(np.int64)
            at = at[at < words.count[i]] + words.first[i]
            depth[at] += 1
            np.subtract.at(depth, np.minimum(at + window, words.first[i] + words.count[i]), 1)
    return np.cumsum(depth[:-1]) > 0


def kept_words(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_words, n_removed and the kept text, words joined by one space, of every row."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for run in K.runs(batch.column("text")):
                words = K.words_of(run)
                gone = covered(run, words, batch.column("places"), window)
                removed = np.bincount(words.text[gone], minlength=len(run)).astype(np.int64)
                data, texts = run.data.tobytes(), []
                for i in range(len(run)):
                    w = np.flatnonzero(~gone[words.first[i]:words.first[i] + words.count[i]]) + words.first[i]
                    texts.append(b" ".join([data[a:b] for a, b in zip(words.begin[w].tolist(), words.end[w].tolist(), strict=True)]).decode())
                yield pa.RecordBatch.from_arrays([batch.column("doc_id").slice(run.first, len(run)), pa.array(words.count.astype(np.int64)), pa.array(removed), pa.array(texts, pa.string())],
                                                 ["doc_id", "n_words", "n_removed", "kept"])

    found = docs.select("doc_id", "text").join(repeated(docs, window), "doc_id", "left")
    return found.select("doc_id", "text", "places").mapInArrow(kernel, "doc_id long, n_words long, n_removed long, kept string")


def digest(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    return kept_words(docs, window).select("doc_id", "n_words", "n_removed", F.sha2("kept", 256).alias("kept_sha256"))


def oracle_sql(window: int = WINDOW) -> str:
    """Every window by its words; meant for tables whose windows fit in memory."""
    return f"""
    WITH d AS (SELECT doc_id, regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+') AS w FROM documents),
    p AS (SELECT doc_id, w, unnest(range(1, len(w) - {window - 2})) AS i FROM d),
    m AS (SELECT doc_id, i, md5(array_to_string(w[i:i + {window - 1}], ' ')) AS h FROM p),
    f AS (SELECT h, min(doc_id) AS least FROM m GROUP BY h),
    g AS (SELECT DISTINCT doc_id, unnest(range(i, i + {window})) AS i FROM m JOIN f USING (h) WHERE least < doc_id),
    o AS (SELECT doc_id, unnest(w) AS word, unnest(range(1, len(w) + 1)) AS i FROM d),
    k AS (SELECT doc_id, count(*) AS n, string_agg(word, ' ' ORDER BY i) AS kept FROM o ANTI JOIN g USING (doc_id, i) GROUP BY doc_id)
    SELECT doc_id, len(w)::BIGINT AS n_words, (len(w) - coalesce(n, 0))::BIGINT AS n_removed, sha256(coalesce(kept, '')) AS kept_sha256
    FROM d LEFT JOIN k USING (doc_id)"""
