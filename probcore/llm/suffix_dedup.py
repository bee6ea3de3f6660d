"""Removal of every 200-byte string that occurs twice, by prefix-free parsing.

A rolling hash of GRAM bytes sets triggers: a place whose hash is the least of
the REACH + 1 places from some window's start. The triggers cut the corpus into
overlapping phrases; a phrase is the bytes of all windows whose first least
place is one trigger. Which phrase a window lies in, and where in it, depends on
the window's own bytes, so equal windows lie at equal places of phrases that
meet in the KEY bytes from the trigger on.

Corpus order is then settled in two steps instead of by sorting every suffix:

1. Parse. A phrase that occurs twice has all its windows repeated; one whose
   trigger key is unique has none. Both are settled by counts over the parse.
2. Dictionary. Among the distinct phrases that share a key and differ, each is
   taken once, however often it occurs, and cut into blocks of BLOCK windows at
   fixed distances from its trigger. Equal blocks have all windows repeated; a
   block whose core, the bytes that all its windows share, is unique has none;
   the windows of the others, at the very edges of repeats, are compared by hash.

So highly repetitive text costs a row for each phrase, about WINDOW / 3 bytes
apart, and only distinct phrases at the edges of repeats are opened. Hashes have
64 bits. Groups are counted by partial aggregates and joined back, never gathered.

Defined results: a null text is empty; texts under 200 bytes lose nothing; exact
repeats of a row count as two documents; rows with a null doc_id are documents of
their own; texts under one doc_id are told apart; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .store import materialize

WINDOW = 200
KEY = 64
GRAM = 16
BLOCK = 16


def sliding_least(values: np.ndarray, size: int) -> np.ndarray:
    """The least of each `size` consecutive values, in log2(size) passes."""
    out, have = values, 1
    while have < size:
        step = min(have, size - have)
        out = np.minimum(out[:-step], out[step:])
        have += step
    return out


def phrases_of(run: K.Run, window: int = WINDOW, key: int = KEY, gram: int = GRAM) -> tuple[np.ndarray, ...]:
    """(text, trigger, first window, number of windows) of each phrase of a run, places within the run."""
    none = np.zeros(0, np.int64)
    n = len(run.data)
    if n < window:
        return none, none, none, none
    places = np.arange(n - gram + 1)
    rolled = K.Stretches(K.BYTE_CODE[run.data]).hash(places, places + gram)
    packed = (rolled >> K.U(32) << K.U(32)) | places.astype(K.U)
    least = sliding_least(packed, window - key + 1)
    size = run.stops - run.starts
    owner = np.repeat(np.arange(len(run)), size)
    start = np.flatnonzero(np.repeat(run.stops, size) - np.arange(n) >= window)
    if not len(start):
        return none, none, none, none
    trigger = (least[start] & K.U(0xFFFFFFFF)).astype(np.int64)
    first, count = K.grouped(trigger)
    return owner[start[first]], trigger[first], start[first], count


def parse(docs: DataFrame, window: int = WINDOW, key: int = KEY) -> DataFrame:
    """(k, b, doc_id, lo, n, t): trigger key, phrase, document, the phrase's first window and number of windows, and how far its trigger is from the first."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for run in K.runs(batch.column("text")):
                text, trigger, lo, count = phrases_of(run, window, key)
                cut = K.Stretches(K.BYTE_CODE[run.data])
                k = cut.hash(trigger, trigger + key)
                b = K.mix(cut.hash(lo, lo + count - 1 + window) + K.mix((trigger - lo).astype(K.U) << K.U(32) | count.astype(K.U)))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(K.signed(k)), pa.array(K.signed(b)), pa.array(ids[run.first + text]), pa.array((lo - run.starts[text]).astype(np.int32)), pa.array(count.astype(np.int32)), pa.array((trigger - lo).astype(np.int32))],
                    ["k", "b", "doc_id", "lo", "n", "t"])

    return docs.select("doc_id", "text").mapInArrow(kernel, "k long, b long, doc_id long, lo int, n int, t int")


def _parts(batch: pa.RecordBatch, run: K.Run, names: tuple[str, ...]) -> list[np.ndarray]:
    """For every part of a run's texts: the text it is in, then the named fields."""
    sub = batch.column("parts").slice(run.first, len(run))
    flat = sub.flatten()
    return [np.repeat(np.arange(len(run)), np.asarray(sub.value_lengths())), *(flat.field(x).to_numpy(zero_copy_only=False) for x in names)]


def _each(lo: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(part, place) of every window of parts that start at lo and have n windows."""
    part = np.repeat(np.arange(len(lo)), n)
    return part, lo[part] + np.arange(len(part)) - np.repeat(np.cumsum(n) - n, n)


def blocks(docs: DataFrame, phrases: DataFrame, window: int = WINDOW, block: int = BLOCK) -> DataFrame:
    """(core, f, b, single, doc_id, lo, n): the blocks of the phrases in `phrases` (doc_id, parts), by their cores and whole bytes."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for run in K.runs(batch.column("text")):
                owner, lo, n, t, b, single = _parts(batch, run, ("lo", "n", "t", "b", "single"))
                part, place = _each(lo.astype(np.int64), n)
                away = t[part] - (place - lo[part])
                first, count = K.grouped(part * (1 << 20) + away // block)
                part, place, away = part[first], place[first], away[first]
                begin, nth = run.starts[owner[part]] + place, away // block
                cut = K.Stretches(K.BYTE_CODE[run.data])
                inner = begin + away - nth * block
                core = K.mix(cut.hash(inner, inner + window - block + 1) + nth.astype(K.U))
                f = K.mix(cut.hash(begin, begin + count - 1 + window) + K.mix(away.astype(K.U) << K.U(32) | count.astype(K.U)))
                yield pa.RecordBatch.from_arrays(
                    [pa.array(K.signed(core)), pa.array(K.signed(f)), pa.array(b[part]), pa.array(single[part]), pa.array(ids[run.first + owner[part]]), pa.array(place.astype(np.int32)), pa.array(count.astype(np.int32))],
                    ["core", "f", "b", "single", "doc_id", "lo", "n"])

    joined = docs.select("doc_id", "text").join(phrases, "doc_id")
    return joined.select("doc_id", "text", "parts").mapInArrow(kernel, "core long, f long, b long, single boolean, doc_id long, lo int, n int")


def opened(docs: DataFrame, parts: DataFrame, window: int = WINDOW) -> DataFrame:
    """(h, f, single, doc_id, place): the windows of the blocks in `parts` (doc_id, parts)."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ids = batch.column("doc_id").to_numpy(zero_copy_only=False)
            for run in K.runs(batch.column("text")):
                owner, lo, n, f, single = _parts(batch, run, ("lo", "n", "f", "single"))
                part, place = _each(lo.astype(np.int64), n)
                at = run.starts[owner[part]] + place
                h = K.Stretches(K.BYTE_CODE[run.data]).hash(at, at + window)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(K.signed(h)), pa.array(f[part]), pa.array(single[part]), pa.array(ids[run.first + owner[part]]), pa.array(place.astype(np.int32))],
                    ["h", "f", "single", "doc_id", "place"])

    joined = docs.select("doc_id", "text").join(parts, "doc_id")
    return joined.select("doc_id", "text", "parts").mapInArrow(kernel, "h long, f long, single boolean, doc_id long, place int")


def _by_document(rows: DataFrame, *fields: str) -> DataFrame:
    return rows.groupBy("doc_id").agg(F.collect_list(F.struct(*fields)).alias("parts"))


def repeated(docs: DataFrame, window: int = WINDOW, key: int = KEY) -> DataFrame:
    """(doc_id, spans array<struct<lo, stop>>): stretches of bytes, places in the text, covered by repeated windows.

    `doc_id` is any long that tells texts apart.
    """
    stop = (F.col("lo") + F.col("n") - 1 + window).alias("stop")
    parsed = parse(docs, window, key)
    keys = materialize(parsed.groupBy("k").agg(F.count("*").alias("c")).where("c > 1").select("k"), "keys")
    found = materialize(parsed.join(keys, "k", "left_semi"), "phrases")
    words = materialize(found.groupBy("b").agg(F.count("*").alias("c"), F.min(F.struct("doc_id", "lo", "n", "t", "k")).alias("rep")), "dictionary")
    whole = found.join(words.where("c > 1").select("b"), "b", "left_semi").select("doc_id", "lo", stop)
    mixed = materialize(words.groupBy("rep.k").agg(F.count("*").alias("c")).where("c > 1").select("k"), "mixed")
    edge = words.select("b", (F.col("c") == 1).alias("single"), "rep.*").join(mixed, "k", "left_semi")
    cut = materialize(blocks(docs, _by_document(edge, "lo", "n", "t", "b", "single"), window), "blocks")
    # One entry for each distinct block, with the number of phrases that hold it.
    distinct = materialize(cut.groupBy("core", "f").agg(F.min("b").alias("x"), F.max("b").alias("y"), F.min(F.struct("doc_id", "lo", "n", "single")).alias("rep")), "distinct")
    equal = materialize(distinct.where("x != y").select("f"), "equal")
    inner = cut.where("single").join(equal, "f", "left_semi").select("doc_id", "lo", stop)
    near = materialize(distinct.groupBy("core").agg(F.count("*").alias("c")).where("c > 1").select("core"), "cores")
    last = distinct.join(near, "core", "left_semi").select("f", (F.col("rep.single") & (F.col("x") == F.col("y"))).alias("single"), "rep.doc_id", "rep.lo", "rep.n")
    dense = materialize(opened(docs, _by_document(last, "lo", "n", "f", "single"), window), "windows")
    twice = materialize(dense.groupBy("h").agg(F.min("f").alias("x"), F.max("f").alias("y")).where("x != y").select("h"), "twice")
    outer = dense.where("single").join(twice, "h", "left_semi").select("doc_id", F.col("place").alias("lo"), (F.col("place") + window).alias("stop"))
    return whole.unionByName(inner).unionByName(outer).groupBy("doc_id").agg(F.collect_list(F.struct("lo", "stop")).alias("spans"))


def cut_repeats(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    """doc_id, n_bytes, n_removed, n_spans, and the kept bytes, of every row."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            spans = batch.column("spans")
            for run in K.runs(batch.column("text")):
                data, size = run.data.tobytes(), run.stops - run.starts
                removed, count, kept = np.zeros(len(run), np.int64), np.zeros(len(run), np.int64), []
                for i in range(len(run)):
                    own, s = data[run.starts[i]:run.stops[i]], spans[run.first + i]
                    if s.is_valid and len(s.values):
                        lo, stop = (np.minimum(s.values.field(x).to_numpy(zero_copy_only=False).astype(np.int64), size[i]) for x in ("lo", "stop"))
                        order = np.argsort(lo, kind="stable")
                        lo, reach = lo[order], np.maximum.accumulate(stop[order])
                        new = np.flatnonzero(np.concatenate([[True], lo[1:] > reach[:-1]]))
                        a, z = lo[new], reach[np.concatenate([new[1:] - 1, [len(lo) - 1]])]
                        removed[i], count[i] = (z - a).sum(), len(new)
                        own = b"".join([own[x:y] for x, y in zip([0, *z.tolist()], [*a.tolist(), len(own)], strict=True)])
                    kept.append(own)
                yield pa.RecordBatch.from_arrays(
                    [batch.column("doc_id").slice(run.first, len(run)), pa.array(size.astype(np.int64)), pa.array(removed), pa.array(count), pa.array(kept, pa.binary())],
                    ["doc_id", "n_bytes", "n_removed", "n_spans", "kept"])

    # Rows are told apart by id and text, so null ids count too and texts under one id don't mix.
    named = docs.select("doc_id", "text", F.xxhash64("doc_id", "text").alias("named"))
    spans = repeated(named.select(F.col("named").alias("doc_id"), "text"), window).withColumnRenamed("doc_id", "named")
    found = named.join(spans, "named", "left")
    return found.select("doc_id", "text", "spans").mapInArrow(kernel, "doc_id long, n_bytes long, n_removed long, n_spans long, kept binary")


def digest(docs: DataFrame, window: int = WINDOW) -> DataFrame:
    return cut_repeats(docs, window).select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("kept", 256).alias("kept_sha256"))


def oracle_sql(window: int = WINDOW) -> str:
    """Every window by its bytes, as two hexadecimal digits each; meant for tables whose windows fit in memory."""
    return f"""
    WITH d AS (SELECT doc_id, hex(encode(coalesce(text, ''))) AS x FROM documents),
    c AS (SELECT doc_id, j, substr(x, 2 * j + 1, {2 * (500 + window - 1)}) AS y FROM (SELECT doc_id, x, unnest(range(0, length(x) // 2, 500)) AS j FROM d)),
    p AS (SELECT doc_id, j, y, unnest(range(0, least(500, length(y) // 2 - {window - 1}))) AS i FROM c),
    m AS (SELECT doc_id, j + i AS i, md5(substr(y, 2 * i + 1, {2 * window})) AS h FROM p),
    t AS (SELECT h FROM m GROUP BY h HAVING count(*) > 1),
    g AS (SELECT doc_id, i, (i > lag(i) OVER (PARTITION BY doc_id ORDER BY i) + {window}) IS NOT FALSE AS fresh FROM m SEMI JOIN t USING (h)),
    r AS (SELECT doc_id, i, sum(fresh::INT) OVER (PARTITION BY doc_id ORDER BY i) AS run FROM g),
    s AS (SELECT doc_id, min(i) AS lo, max(i) + {window} AS stop FROM r GROUP BY doc_id, run),
    b AS (SELECT doc_id, lo, stop, coalesce(lag(stop) OVER (PARTITION BY doc_id ORDER BY lo), 0) AS since FROM s),
    k AS (SELECT doc_id, count(*) AS n_spans, sum(stop - lo) AS n_removed, max(stop) AS last,
                 string_agg(substr(x, 2 * since + 1, 2 * (lo - since)), '' ORDER BY lo) AS head FROM b JOIN d USING (doc_id) GROUP BY doc_id)
    SELECT doc_id, (length(x) // 2)::BIGINT AS n_bytes, coalesce(n_removed, 0)::BIGINT AS n_removed, coalesce(n_spans, 0)::BIGINT AS n_spans,
           sha256(unhex(coalesce(head, '') || substr(x, 2 * coalesce(last, 0) + 1))) AS kept_sha256
    FROM d LEFT JOIN k USING (doc_id)"""
