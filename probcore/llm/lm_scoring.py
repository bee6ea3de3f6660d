"""Bigram scoring with a log-frequency Bloom filter that is broadcast to the workers.

Counts of words and word pairs are quantised to q = floor(log_B count), and the
filter holds the keys (n-gram, 0), ..., (n-gram, q). A count is read back by
probing levels 0, 1, ... until one is missing, so an n-gram that was never seen
is nearly always answered by one probe, and errors only ever overestimate.

The n-grams are spread over segments by hash. A task packs what it has counted
into one sorted array for each segment; one shuffle brings a segment's arrays
together, sums them exactly, and the segment's stretch of the filter is made
from that sum alone. The number of segments follows the number of shuffle
partitions, so no task holds more than its share. The filter has BITS_PER_KEY
bits for each key, however many there are. Up to MAX_BITS in all it is
broadcast; a larger one stays in the shared folder as a row for each segment,
and the n-grams of each chunk of texts are sent to their segments, answered
there and sent back. Both ways ask the same filter and give the same scores.

A pair (u, v) has probability (c(uv) + M p(v)) / (c(u) + M), p(v) the unigram
estimate with 0.5 added, all counts probed from the filter.

The base score uses exact counts. Words with at least a certain count, at most
HEAD_WORDS of them, are broadcast; the rest are joined.

Defined results: a null text is empty and scores its end token; a null doc_id is
training data; without training data N = 0 and every count is 0; repeated rows
are documents of their own; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernels as K
from .store import materialize, setting

FOLDS, HELD_OUT = 5, 1
BASE = 2 ** 0.5
PROBES = 4
BITS_PER_KEY = 8
#: The largest filter that is broadcast; what is larger is asked segment by segment, for the n-grams of ASKED bytes of text at a time.
#: A worker takes some 50 bytes for each byte of text that it holds at once, so a chunk has no more text than a run of the broadcast way.
MAX_BITS = 1 << 30
ASKED = 1 << 20
#: N-grams that one call answers.
ANSWERED = 1 << 20
HEAD_WORDS = 1 << 20
PRIOR = 1000.0
FLUSH = 1_000_000
#: Rows of segments in one Arrow batch, and n-grams in one stored row: what bounds the buffers of readers and writers.
SLICE, STORED = 32, 1 << 14
END = K.mix(np.array([0xE0D], K.U))


def with_fold(docs: DataFrame) -> DataFrame:
    held = F.coalesce(F.pmod(F.crc32(F.col("doc_id").cast("string").cast("binary")), F.lit(FOLDS)) == HELD_OUT, F.lit(False))
    return docs.select("doc_id", "text", held.alias("held_out"))


def tokens(run: K.Run) -> tuple[np.ndarray, np.ndarray]:
    """(text, code) of every token: a text's words in lower case, then the end."""
    words = K.words_of(run)
    n = len(words.begin) + len(run)
    code, text = np.empty(n, K.U), np.empty(n, np.int64)
    ends = np.cumsum(words.count) + np.arange(len(run))
    code[ends], text[ends] = END, np.arange(len(run))
    at = np.arange(len(words.begin)) + words.text
    code[at], text[at] = K.word_codes(run, words, lower=True), words.text
    return text, code


def pairs(code: np.ndarray) -> np.ndarray:
    """Codes of each token after the one before it; a text's first token follows an end."""
    before = np.concatenate([END, code[:-1]])
    return K.mix(before * K.U(0xD6E8FEB86659FD93) + code)


def segment_of(h: np.ndarray, segments: int) -> np.ndarray:
    return ((h >> K.U(32)) * K.U(segments) >> K.U(32)).astype(np.int64)


def summed(h: np.ndarray, n: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    order = np.argsort(h, kind="stable")
    h, n = h[order], n[order]
    first, _ = K.grouped(h)
    return h[first], np.add.reduceat(n, first) if len(first) else n


PACKED = "segment int, words binary, word_n binary, pairs binary, pair_n binary"


def _u64(column: pa.Array) -> np.ndarray:
    parts = [np.frombuffer(x, K.U) for x in column.to_pylist()]
    return np.concatenate(parts) if parts else np.zeros(0, K.U)


def count_ngrams(train: DataFrame, segments: int) -> DataFrame:
    """Rows of STORED n-grams at most, a segment's rows together: sorted codes, their exact counts, and in its first row its totals."""

    def flush(codes: list[np.ndarray], grams: list[np.ndarray]) -> Iterator[pa.RecordBatch]:
        sides = []
        for parts in (codes, grams):
            h, n = np.unique(np.concatenate(parts), return_counts=True)
            n, cut = n.astype(np.uint64), np.searchsorted(segment_of(h, segments), np.arange(segments + 1))
            sides += [[x[cut[i]:cut[i + 1]].tobytes() for i in range(segments)] for x in (h, n)]
        for i in range(0, segments, SLICE):
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(i, min(i + SLICE, segments), dtype=np.int32)), *(pa.array(x[i:i + SLICE], pa.binary()) for x in sides)], ["segment", "words", "word_n", "pairs", "pair_n"])

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, grams, held = [], [], 0
        for batch in batches:
            for run in K.runs(batch.column("text")):
                _, code = tokens(run)
                codes.append(code)
                grams.append(pairs(code))
                held += len(code)
                if held >= FLUSH:
                    yield from flush(codes, grams)
                    codes, grams, held = [], [], 0
        if held:
            yield from flush(codes, grams)

    def gather(key: tuple, tables: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held = list(tables)
        col = lambda name: np.concatenate([_u64(b.column(name)) for b in held])
        w, wn = summed(col("words"), col("word_n"))
        p, pn = summed(col("pairs"), col("pair_n"))
        keys = int((level_of(wn) + 1).sum() + (level_of(pn) + 1).sum())
        size = np.bincount(np.log2(wn.astype(np.float64)).astype(np.int64), minlength=64).tolist()
        for i in range(0, max(len(w), len(p), 1), STORED):
            cut = [pa.array([x[i:i + STORED].tobytes()], pa.binary()) for x in (w, wn, p, pn)]
            told = [len(w), int(wn.sum()), keys] if i == 0 else [0, 0, 0]
            yield pa.RecordBatch.from_arrays(
                [pa.array([key[0].as_py()], pa.int32()), *cut, *(pa.array([x], pa.int64()) for x in told), pa.array([size if i == 0 else []], pa.list_(pa.int64()))],
                ["segment", "words", "word_n", "pairs", "pair_n", "distinct", "total", "keys", "by_log2"])

    packed = train.select("text").mapInArrow(kernel, PACKED)
    return packed.groupBy("segment").applyInArrow(gather, PACKED + ", distinct long, total long, keys long, by_log2 array<long>")


def level_of(n: np.ndarray) -> np.ndarray:
    return np.floor(np.log(n.astype(np.float64)) / np.log(BASE) + 1e-9).astype(np.int64)


def middle(level: np.ndarray) -> np.ndarray:
    return np.where(level < 0, 0.0, (BASE ** level + np.maximum(BASE ** (level + 1.0) - 1, BASE ** level)) / 2)


class LogFrequencyFilter:
    """The filter: `segments` stretches of `bits` bits each, in one byte array; no level over `top` was written."""

    def __init__(self, data: np.ndarray, segments: int, bits: int, top: int = 127):
        self.data, self.segments, self.bits, self.top = data, segments, bits, top

    @staticmethod
    def probe(h: np.ndarray, level: int) -> tuple[np.ndarray, np.ndarray]:
        """First place and step of the keys (h, level), before the modulus."""
        x = K.mix(h + K.U((level + 1) * 0x9E3779B97F4A7C15 & (1 << 64) - 1))
        return x, (x >> K.U(33)) | K.U(1)

    @classmethod
    def mark(cls, on: np.ndarray, h: np.ndarray, n: np.ndarray) -> None:
        """Set the bits of n-grams and their counts in one segment's stretch."""
        level = level_of(n)
        for q in range(int(level.max(initial=-1)) + 1):
            x, step = cls.probe(h[level >= q], q)
            for j in range(PROBES):
                on[((x + K.U(j) * step) % K.U(len(on))).astype(np.int64)] = True

    def counts(self, h: np.ndarray) -> np.ndarray:
        """Estimated counts: 0, or the middle of the highest level in an unbroken run of levels found."""
        return middle(self.levels(h, segment_of(h, self.segments) * self.bits))

    def levels(self, h: np.ndarray, base: np.ndarray) -> np.ndarray:
        """The highest level in an unbroken run of levels found, or -1; base is where the stretch of each n-gram begins."""
        found, alive = np.full(len(h), -1, np.int64), np.arange(len(h))
        for level in range(self.top + 1):
            alive = alive[self._holds(h, base, alive, level)]
            if not len(alive):
                break
            found[alive] = level
        return found

    def _holds(self, h: np.ndarray, base: np.ndarray, rows: np.ndarray, level: int) -> np.ndarray:
        hit, left = np.ones(len(rows), bool), np.arange(len(rows))
        x, step = self.probe(h[rows], level)
        for j in range(PROBES):
            at = ((x[left] + K.U(j) * step[left]) % K.U(self.bits)).astype(np.int64) + base[rows[left]]
            ok = (self.data[at >> 3] >> (at & 7).astype(np.uint8)) & 1 == 1
            hit[left[~ok]] = False
            left = left[ok]
        return hit


def stretches(counts: DataFrame, bits: int) -> DataFrame:
    """(segment, bits): each counted segment's stretch of the filter. Rows of a segment that were read by two tasks come as two stretches."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        now, on = None, np.zeros(bits, bool)

        def done() -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([now], pa.int32()), pa.array([np.packbits(on, bitorder="little").tobytes()], pa.binary())], ["segment", "bits"])

        for batch in batches:
            for i, segment in enumerate(batch.column("segment").to_pylist()):
                if segment != now:
                    if now is not None:
                        yield done()
                    now = segment
                    on[:] = False
                for code, n in (("words", "word_n"), ("pairs", "pair_n")):
                    LogFrequencyFilter.mark(on, *(np.frombuffer(batch.column(c)[i].as_buffer(), K.U) for c in (code, n)))
        if now is not None:
            yield done()

    return counts.select("segment", "words", "word_n", "pairs", "pair_n").mapInArrow(kernel, "segment int, bits binary")


def build_filter(counts: DataFrame, segments: int, bits: int, top: int) -> LogFrequencyFilter:
    """The whole filter on the driver, to be broadcast."""
    data = np.zeros(segments * bits // 8, np.uint8)
    with setting(counts.sparkSession, "spark.sql.execution.arrow.maxRecordsPerBatch", "64"):
        parts = stretches(counts, bits).toArrow()
    for batch in parts.to_batches():
        for s, own in zip(batch.column("segment").to_pylist(), batch.column("bits"), strict=True):
            data[s * bits // 8:(s + 1) * bits // 8] |= np.frombuffer(own.as_buffer(), np.uint8)
    return LogFrequencyFilter(data, segments, bits, top)


COLUMNS = ("doc_id", "held_out", "row")
CHUNK = "run long, doc_id array<long>, held_out array<boolean>, row array<long>, text array<string>"


def chunked(rows: DataFrame) -> DataFrame:
    """Rows of whole texts of about ASKED bytes, named by the first of their rows."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for run in K.runs(batch.column("text"), ASKED):
                own = [pa.ListArray.from_arrays(pa.array([0, len(run)], pa.int32()), batch.column(c).slice(run.first, len(run))) for c in (*COLUMNS, "text")]
                yield pa.RecordBatch.from_arrays([batch.column("row").slice(run.first, 1), *own], ["run", *COLUMNS, "text"])

    return rows.select(*COLUMNS, "text").mapInArrow(kernel, CHUNK)


def asked_codes(code: np.ndarray) -> np.ndarray:
    """The sorted n-grams that the scores of a chunk's tokens ask for."""
    return np.unique(np.concatenate([END, code, pairs(code)]))


def answered(chunks: DataFrame, stored: DataFrame, segments: int, bits: int, top: int) -> DataFrame:
    """(run, segment, levels): for each chunk and segment, the levels of the chunk's n-grams of that segment in their order."""

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for run, texts in zip(batch.column("run"), batch.column("text"), strict=True):
                for own in K.runs(texts.values, 1 << 62):
                    h = asked_codes(tokens(own)[1])
                    cut = np.searchsorted(segment_of(h, segments), np.arange(segments + 1))
                    some = np.flatnonzero(cut[1:] > cut[:-1])
                    for at in (some[i:i + SLICE] for i in range(0, len(some), SLICE)):
                        yield pa.RecordBatch.from_arrays(
                            [pa.array([run.as_py()] * len(at), pa.int64()), pa.array(at.astype(np.int32)), pa.array([h[cut[i]:cut[i + 1]].tobytes() for i in at], pa.binary())], ["run", "segment", "codes"])

    def answer(key: tuple, asked: pa.Table, own: pa.Table) -> pa.Table:
        data = np.zeros(bits // 8, np.uint8)
        for x in own.column("bits"):
            data |= np.frombuffer(x.as_buffer(), np.uint8)
        filt, levels = LogFrequencyFilter(data, 1, bits, top), []
        codes = asked.column("codes").to_pylist()
        end = np.cumsum([len(x) // 8 for x in codes])
        first = 0
        while first < len(codes):
            done = end[first - 1] if first else 0
            last = max(first + 1, int(np.searchsorted(end, done + ANSWERED, "right")))
            h = np.frombuffer(b"".join(codes[first:last]), K.U)
            told = filt.levels(h, np.zeros(len(h), np.int64)).astype(np.int8)
            levels += [x.tobytes() for x in np.split(told, end[first:last - 1] - done)]
            first = last
        return pa.table({"run": asked.column("run"), "segment": asked.column("segment"), "levels": pa.array(levels, pa.binary())})

    asked = chunks.select("run", "text").mapInArrow(ask, "run long, segment int, codes binary")
    return asked.groupBy("segment").cogroup(stored.groupBy("segment")).applyInArrow(answer, "run long, segment int, levels binary")


def word_counts(counts: DataFrame, least: int, most: int) -> DataFrame:
    """(code, n) of the words with least <= n < most."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            w, n = _u64(batch.column("words")), _u64(batch.column("word_n")).astype(np.int64)
            own = (n >= least) & (n < most)
            yield pa.RecordBatch.from_arrays([pa.array(K.signed(w[own])), pa.array(n[own])], ["code", "n"])

    return counts.select("words", "word_n").mapInArrow(kernel, "code long, n long")


def score(docs: DataFrame, head_words: int = HEAD_WORDS) -> DataFrame:
    """doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score of every row."""
    spark = docs.sparkSession
    segments = max(16, 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    folded = with_fold(docs)
    counts = materialize(count_ngrams(folded.where("not held_out"), segments), "ngrams")
    t = counts.agg(F.sum("distinct").alias("v"), F.sum("total").alias("n"), F.sum("keys").alias("keys"), *[F.sum(F.get("by_log2", F.lit(i))).alias(f"b{i}") for i in range(64)]).first()
    v, total = t["v"] or 0, t["n"] or 0
    keys = t["keys"] or 0
    bits = max(64, keys * BITS_PER_KEY // segments // 64 * 64)
    top = 2 * max((i for i in range(64) if t[f"b{i}"]), default=0) + 1  # no pair is commoner than its second word
    power, held = 63, 0
    while power >= 0 and held + (t[f"b{power}"] or 0) <= head_words:
        held += t[f"b{power}"] or 0
        power -= 1
    least = 1 << (power + 1)
    head = word_counts(counts, least, 1 << 62).toArrow()
    code, n = head.column("code").to_numpy().view(K.U), head.column("n").to_numpy()
    order = np.argsort(code)
    whole = bits * segments <= max(MAX_BITS, 64 * segments)
    lfbf = build_filter(counts, segments, bits, top) if whole else None
    shared = spark.sparkContext.broadcast((lfbf and lfbf.data, code[order], n[order]))
    mass = total + 0.5 * (v + 1)
    columns = ["doc_id", "held_out", "row", "n_tokens", "n_known", "base", "score", "tail", "tail_n"]
    kinds = "doc_id long, held_out boolean, row long, n_tokens long, n_known long, base double, score double, tail array<long>, tail_n array<long>"

    def scores(text: np.ndarray, code: np.ndarray, m: int, counted: Callable[[np.ndarray], np.ndarray]) -> list[pa.Array]:
        """All columns after the row's for a run of m texts; `counted` gives the filter's counts."""
        _, head_code, head_n = shared.value
        size = np.bincount(text, minlength=m)
        unique, back = np.unique(code, return_inverse=True)
        at = np.minimum(np.searchsorted(head_code, unique), max(len(head_code) - 1, 0))
        there = head_code[at] == unique if len(head_code) else np.zeros(len(unique), bool)
        exact = np.where(there, head_n[at] if len(head_code) else 0, 0)
        known = np.bincount(text, there[back], minlength=m)
        base = np.bincount(text, np.where(there, np.log10(exact + 0.5), 0.0)[back], minlength=m)
        rest = np.flatnonzero(~there[back])
        tail_key, tail_n = np.unique(np.stack([text[rest], back[rest]]), axis=1, return_counts=True) if len(rest) else (np.zeros((2, 0), np.int64), np.zeros(0, np.int64))
        cut = np.searchsorted(tail_key[0], np.arange(m + 1)).astype(np.int32)
        seen = counted(unique)
        p = ((seen + 0.5) / mass)[back]
        before = np.concatenate([counted(END), seen[back[:-1]]])
        both = np.minimum(counted(pairs(code)), before)
        both[seen[back] == 0] = 0
        value = np.bincount(text, np.log10((both + PRIOR * p) / (before + PRIOR)), minlength=m)
        return [pa.array(size), pa.array(known.astype(np.int64)), pa.array(base), pa.array(value),
                pa.ListArray.from_arrays(pa.array(cut), pa.array(K.signed(unique[tail_key[1]]))), pa.ListArray.from_arrays(pa.array(cut), pa.array(tail_n.astype(np.int64)))]

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        filt = LogFrequencyFilter(shared.value[0], segments, bits, top)
        for batch in batches:
            for run in K.runs(batch.column("text")):
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(run.first, len(run)) for c in COLUMNS), *scores(*tokens(run), len(run), filt.counts)], columns)

    def finish(key: tuple, chunk: pa.Table, levels: pa.Table) -> pa.Table:
        own = {c: chunk.column(c)[0].values for c in (*COLUMNS, "text")}
        run = next(K.runs(own["text"], 1 << 62))
        text, code = tokens(run)
        h = asked_codes(code)
        told = levels.sort_by("segment").column("levels")
        value = middle(np.concatenate([np.frombuffer(x.as_buffer(), np.int8) for x in told]).astype(np.int64))
        return pa.table([*(own[c] for c in COLUMNS), *scores(text, code, len(run), lambda x: value[np.searchsorted(h, x)])], columns)

    rows = folded.withColumn("row", F.monotonically_increasing_id())
    if whole:
        scored = materialize(rows.select(*COLUMNS, "text").mapInArrow(kernel, kinds), "scored")
    else:
        stored = materialize(stretches(counts, bits), "stretches")
        with setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "2048"):
            chunks = materialize(chunked(rows), "chunks")
        with setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "32"):
            told = materialize(answered(chunks, stored, segments, bits, top), "answers")
        scored = materialize(chunks.groupBy("run").cogroup(told.groupBy("run")).applyInArrow(finish, kinds), "scored")
    shared.destroy()
    tail = materialize(word_counts(counts, 1, least), "tail")
    each = scored.where(F.size("tail") > 0).select("row", F.explode(F.arrays_zip(F.col("tail").alias("code"), F.col("tail_n").alias("k"))).alias("t")).select("row", "t.code", "t.k")
    found = each.join(tail, "code").groupBy("row").agg(F.sum("k").alias("k"), F.sum(F.col("k") * F.log10(F.col("n") + 0.5)).alias("more"))
    full = scored.drop("tail").join(found, "row", "left").fillna(0, ["k"]).fillna(0.0, ["more"])
    unseen = F.aggregate("tail_n", F.lit(0).cast("bigint"), lambda s, x: s + x) - F.col("k")
    base = F.col("base") + F.col("more") + unseen * F.log10(F.lit(0.5)) - F.col("n_tokens") * F.log10(F.lit(float(mass)))
    return full.select("doc_id", "held_out", "n_tokens", (F.col("n_known") + F.col("k")).alias("n_known"), F.lit(total).cast("bigint").alias("train_tokens"), base.alias("base_score"), "score")
