"""Near-duplicate classes by improved consistent weighted sampling over TF-IDF shingles.

A document is the set of its five-word shingles, the j-th occurrence of a
shingle counting as an element of its own, so that sums over elements are sums
over term frequencies. Elements are hashed into SLOTS slots, and a slot's
weight is the inverse document frequency ln(1 + T / c) over the whole corpus
(c of the corpus' T elements fall into it); only these SLOTS totals reach the driver.

Improved consistent weighted sampling draws, for each of the samples, the
element of least ln a = ln c - r (t - beta + 1) with t = floor(ln w / r + beta),
where r, c ~ Gamma(2, 1) and beta ~ U(0, 1) belong to the slot. A slot has one
weight, so ln a is tabulated once and a document's sample is a minimum over
table rows. ROWS samples make a band; documents that agree on a band are
candidates. BANDS bands sample by the TF-IDF weights and PLAIN_BANDS by weights of one.

A pair is a link if its weighted Jaccard similarity, from the whole texts, is
THRESHOLD or more, under the TF-IDF weights or under plain term frequencies (in a
large group of copies the shared shingles are common and would otherwise count
for little). Classes are the connected components of the links.

Exact copies are collapsed first, by a 128-bit digest, and each distinct text gets
a number. A text's sketch is one byte of each sample; a pair passes if its
sketches agree in ESTIMATE or more under either weighting. Then, never by all
pairs of the corpus:

1. Every member of a band bucket is paired with the bucket's leader, the member
   that shares most buckets, and the pairs that pass are verified.
2. Where a bucket still holds several classes, the members outside the leader's
   class meet each other and the leader's class in blocks of BLOCK. Only sketches
   go there, and a block gives the members that have a passing pair of two classes.
3. These members meet once more, now with their elements, and their pairs are
   verified, the most alike first, until they are one class or none is left. A
   block sends links, fewer than it has classes, and no pairs.

Defined results: texts without words are each a class of their own; texts of one
to four words have one shingle, all their words; repeated rows share a class; of
two texts under one doc_id each is in its own class; a null doc_id has a null class
and stands for nobody; other columns are ignored.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..operators.components import components
from . import kernels as K
from .store import materialize, setting

SHINGLE = 5
THRESHOLD = 0.8
BANDS, PLAIN_BANDS, ROWS = 20, 12, 4
KEYS = BANDS + PLAIN_BANDS
SLOT_BITS = 16
SLOTS = 1 << SLOT_BITS
#: Agreement asked of the samples under each weighting: four standard deviations under the threshold.
ESTIMATE = tuple(THRESHOLD - 4 * (THRESHOLD * (1 - THRESHOLD) / (n * ROWS)) ** 0.5 for n in (BANDS, PLAIN_BANDS))
BLOCK = 512
#: Elements whose table rows are held at once, whatever the length of a text.
PIECE = 1 << 15
SEED = 20_240_601


def elements(run: K.Run, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray]:
    """(text, 64-bit element) of a run, elements of a text together and distinct."""
    words = K.words_of(run)
    codes = K.word_codes(run, words)
    at, h = K.window_hashes(codes, words, size)
    text = words.text[at]
    short = np.flatnonzero((words.count > 0) & (words.count < size))
    if len(short):
        first = words.first[short]
        whole = K.Stretches(codes).hash(first, first + words.count[short])
        text, h = np.concatenate([text, short]), np.concatenate([h, whole])
    order = np.lexsort((h, text)) if len(short) else np.argsort(h, kind="stable")
    if not len(short):
        order = order[np.argsort(text[order], kind="stable")]
    text, h = text[order], h[order]
    if not len(h):
        return text, h
    same = np.concatenate([[False], (h[1:] == h[:-1]) & (text[1:] == text[:-1])])
    place = np.arange(len(h))
    occurrence = place - np.maximum.accumulate(np.where(same, 0, place))
    again = occurrence > 0
    h[again] = K.mix(h[again] + occurrence[again].astype(K.U) * K.U(0x632BE59BD9B4E019))
    return text, h


def slot_of(element: np.ndarray) -> np.ndarray:
    return (element >> K.U(64 - SLOT_BITS)).astype(np.int64)


def slot_totals(docs: DataFrame) -> np.ndarray:
    """How many of the corpus' elements fall into each slot; SLOTS rows reach the driver."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        total = np.zeros(SLOTS, np.int64)
        for batch in batches:
            for run in K.runs(batch.column("text")):
                total += np.bincount(slot_of(elements(run)[1]), minlength=SLOTS)
        at = np.flatnonzero(total)
        yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], ["slot", "n"])

    rows = docs.select("text").mapInArrow(kernel, "slot int, n long").groupBy("slot").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(SLOTS, np.int64)
    out[rows.column("slot").to_numpy()] = rows.column("n").to_numpy()
    return out


def slot_weights(totals: np.ndarray) -> np.ndarray:
    return np.log1p(totals.sum() / np.maximum(totals, 1)).astype(np.float32)


def uniform(slot: np.ndarray, stream: int) -> np.ndarray:
    x = K.mix(slot.astype(K.U) + K.mix(np.array([SEED + stream], K.U)))
    return ((x >> K.U(11)).astype(np.float64) + 0.5) / (1 << 53)


def sample_table(weights: np.ndarray, samples: int, first: int = 0) -> np.ndarray:
    """ln a for every slot and each sample from number `first` on."""
    slot, out = np.arange(len(weights)), np.empty((len(weights), samples), np.float32)
    log_w = np.log(np.maximum(weights.astype(np.float64), 1e-12))
    for j in range(samples):
        u = [uniform(slot, 5 * (first + j) + i) for i in range(5)]
        r, c, beta = -np.log(u[0] * u[1]), -np.log(u[2] * u[3]), u[4]
        t = np.floor(log_w / r + beta)
        out[:, j] = np.log(c) - r * (t - beta + 1)
    return out


@lru_cache(maxsize=1)
def _table_of(weights: bytes) -> np.ndarray:
    """Samples by weight, then samples by weights of one."""
    own = np.frombuffer(weights, np.float32)
    return np.concatenate([sample_table(own, BANDS * ROWS), sample_table(np.ones_like(own), PLAIN_BANDS * ROWS, BANDS * ROWS)], axis=1)


def least_of(table: np.ndarray, text: np.ndarray, element: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """(first element, samples) of each text that has elements, PIECE elements at a time."""
    first, _ = K.grouped(text)
    out = np.full((len(first), table.shape[1]), np.inf, np.float32)
    slot = slot_of(element)
    for at in range(0, len(slot), PIECE):
        to = min(at + PIECE, len(slot))
        lo, hi = np.searchsorted(first, at, "right") - 1, np.searchsorted(first, to)
        cut = np.maximum(first[lo:hi], at) - at
        out[lo:hi] = np.minimum(out[lo:hi], np.minimum.reduceat(table[slot[at:to]], cut, axis=0))
    return first, out


def named(text: str = "text") -> Column:
    """The 128-bit digest of a text."""
    return F.unhex(F.md5(F.coalesce(F.col(text), F.lit(""))))


def signatures(docs: DataFrame, weights: np.ndarray) -> DataFrame:
    """(doc_id, copy, bands, sketch): the digest of the whole text, a key for each band and a byte for each sample; no bands for a text without words."""
    shared = docs.sparkSession.sparkContext.broadcast(weights.tobytes())

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        ln_a = _table_of(shared.value)
        for batch in batches:
            for run in K.runs(batch.column("text"), K.CHUNK // 4):
                text, element = elements(run)
                first, least = least_of(ln_a, text, element)
                bits = least.view(np.uint32).astype(K.U).reshape(len(first), KEYS, ROWS)
                key = np.zeros((len(first), KEYS), K.U)
                for j in range(ROWS):
                    key = K.mix(key + bits[:, :, j])
                low = (K.mix(bits.reshape(len(first), KEYS * ROWS)) & K.U(255)).astype(np.uint8)
                bands, sketch = [None] * len(run), [None] * len(run)
                for i, b, x in zip(text[first].tolist(), key.astype(">u8"), low, strict=True):
                    bands[i], sketch[i] = b.tobytes(), x.tobytes()
                yield pa.RecordBatch.from_arrays([*(batch.column(c).slice(run.first, len(run)) for c in ("doc_id", "copy")), pa.array(bands, pa.binary()), pa.array(sketch, pa.binary())], ["doc_id", "copy", "bands", "sketch"])

    return docs.select("doc_id", named().alias("copy"), "text").mapInArrow(kernel, "doc_id long, copy binary, bands binary, sketch binary")


def band_keys(bands: str = "bands") -> Column:
    """The array of keys in a text's packed bands."""
    return F.transform(F.sequence(F.lit(0), F.lit(KEYS - 1)), lambda i: F.substring(bands, i * 8 + 1, F.lit(8)))


def passing(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Whether sketches (rows of a, and of b or one b) agree enough, and the larger agreement."""
    same, cut = a == b, BANDS * ROWS
    by_weight, plain = same[:, :cut].mean(axis=1), same[:, cut:].mean(axis=1)
    return (by_weight >= ESTIMATE[0]) | (plain >= ESTIMATE[1]), np.maximum(by_weight, plain)


def packed(column: pa.Array | pa.ChunkedArray, kind: str) -> np.ndarray:
    """Rows of a binary column of one width as an array."""
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), kind).reshape(len(rows), -1)


def similarity(a: np.ndarray, b: np.ndarray, weights: np.ndarray) -> float:
    """The larger of the weighted and the plain Jaccard similarity of two element sets."""
    both = np.intersect1d(a, b, assume_unique=True)
    if not len(both):
        return 0.0
    wa, wb, shared = (float(weights[slot_of(x)].sum(dtype=np.float64)) for x in (a, b, both))
    return max(shared / (wa + wb - shared), len(both) / (len(a) + len(b) - len(both)))


def screened(pairs: DataFrame, own: DataFrame) -> DataFrame:
    """The pairs (a, b) whose sketches in `own` (id, sketch) agree enough."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if len(batch):
                near, _ = passing(*(packed(batch.column(c), np.uint8) for c in ("sa", "sb")))
                yield batch.select(["a", "b"]).filter(pa.array(near))

    at = lambda end: own.select(F.col("id").alias(end), F.col("sketch").alias(f"s{end}"))
    return pairs.hint("merge").join(at("b"), "b").hint("merge").join(at("a"), "a").select("a", "b", "sa", "sb").mapInArrow(kernel, "a long, b long")


def verified(pairs: DataFrame, texts: DataFrame, weights: np.ndarray, threshold: float = THRESHOLD) -> DataFrame:
    """(a, b, linked) for pairs (a, b) of ids of `texts` (id, text)."""
    spark = pairs.sparkSession
    shared = spark.sparkContext.broadcast(weights)

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        w, kept = shared.value, {}
        for batch in batches:
            a, b = batch.column("a"), batch.column("b")
            linked = np.zeros(len(batch), bool)
            for i in range(len(batch)):
                own = []
                for name, key in (("a_text", a[i].as_py()), ("b_text", b[i].as_py())):
                    if key not in kept:
                        if len(kept) >= 64:
                            kept.clear()
                        kept[key] = elements(next(K.runs(batch.column(name).slice(i, 1))))[1]
                    own.append(kept[key])
                linked[i] = similarity(own[0], own[1], w) >= threshold
            yield pa.RecordBatch.from_arrays([a, b, pa.array(linked)], ["a", "b", "linked"])

    # A leader has very many pairs, so the pairs are sorted and split, never hashed into one table.
    right = pairs.hint("merge").join(texts.select(F.col("id").alias("b"), F.col("text").alias("b_text")), "b")
    joined = right.hint("merge").join(texts.select(F.col("id").alias("a"), F.col("text").alias("a_text")), "a")
    with setting(spark, "spark.sql.execution.arrow.maxRecordsPerBatch", "256"):
        out = materialize(joined.select("a", "b", "a_text", "b_text").mapInArrow(kernel, "a long, b long, linked boolean"), "judged")
    shared.destroy()
    return out


def contents(texts: DataFrame) -> DataFrame:
    """(id, elements): the sorted elements of every text that has words."""

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for run in K.runs(batch.column("text"), K.CHUNK // 4):
                text, element = elements(run)
                first, count = K.grouped(text)
                own = [np.sort(element[f:f + n]).tobytes() for f, n in zip(first.tolist(), count.tolist(), strict=True)]
                yield pa.RecordBatch.from_arrays([batch.column("id").take(pa.array(run.first + text[first])), pa.array(own, pa.binary())], ["id", "elements"])

    return texts.select("id", "text").mapInArrow(kernel, "id long, elements binary")


def _alike(band: int, i: int, j: int, table: pa.Table) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """For each row of block i: the rows of block j of other classes whose sketches agree enough, and how much.

    A pair is looked at in the first band that it shares only.
    """
    sketch, bands = packed(table.column("sketch"), np.uint8), packed(table.column("bands"), np.int64)
    block, kind = table.column("block").to_numpy(), table.column("class").to_numpy()
    left, right = np.flatnonzero(block == i), np.flatnonzero(block == j)
    for x in left:
        other = right[kind[right] != kind[x]]
        other = other[other > x] if i == j else other
        if band:
            other = other[~(bands[other, :band] == bands[x, :band]).any(axis=1)]
        near, agreement = passing(sketch[other], sketch[x])
        yield int(x), other[near], agreement[near]


PLACE = "band int, key binary, i int, j int"


def _screen(key: tuple, table: pa.Table) -> pa.Table:
    """The members of a block pair that have a pair to verify."""
    keep = np.zeros(len(table), bool)
    for x, other, _ in _alike(key[0].as_py(), key[2].as_py(), key[3].as_py(), table):
        keep[other] = True
        keep[x] |= len(other) > 0
    return table.select(["band", "key", "i", "j", "block", "id", "class"]).filter(pa.array(keep))


def _linker(shared, threshold: float):
    """Links between classes within one block or across two.

    Pairs are compared in full, the most alike first, and only while their classes
    are still apart, so a group gives fewer links than it has classes.
    """

    def run(key: tuple, table: pa.Table) -> pa.Table:
        weights = shared.value
        ids, cls, own = (table.column(c).to_pylist() for c in ("id", "class", "elements"))
        pairs = [(-float(g), x, int(y)) for x, other, agreement in _alike(key[0].as_py(), key[2].as_py(), key[3].as_py(), table) for g, y in zip(agreement, other, strict=True)]
        parent = {c: c for c in cls}

        def root(c: int) -> int:
            while parent[c] != c:
                parent[c] = parent[parent[c]]
                c = parent[c]
            return c

        out: list[tuple[int, int]] = []
        for _, x, y in sorted(pairs):
            a, b = root(cls[x]), root(cls[y])
            if a != b and similarity(*(np.frombuffer(own[z], K.U) for z in (x, y)), weights) >= threshold:
                parent[a] = b
                out.append((min(ids[x], ids[y]), max(ids[x], ids[y])))
        return pa.table({"a": pa.array([p[0] for p in out], pa.int64()), "b": pa.array([p[1] for p in out], pa.int64())})

    return run


def with_class(members: DataFrame, roots: DataFrame, id_: str = "id", as_: str = "class") -> DataFrame:
    return members.join(roots.select(F.col("v").alias(id_), F.col("root").alias("of")), id_, "left").withColumn(as_, F.coalesce("of", id_)).drop("of")


def joined_classes(roots: DataFrame, found: DataFrame) -> DataFrame:
    """`roots` (v, root) after the links `found` (a, b): components are taken over classes, not over documents."""
    ends = with_class(with_class(found, roots, "a", "ra"), roots, "b", "rb").select(F.col("ra").alias("a"), F.col("rb").alias("b"))
    up = materialize(ends.where("a != b").distinct(), "classlinks")
    merged = components(up).select(F.col("v").alias("root"), F.col("root").alias("top"))
    alone = merged.select(F.col("root").alias("v"), F.col("root")).join(roots.select("v"), "v", "left_anti")
    return materialize(roots.unionByName(alone).join(merged, "root", "left").select("v", F.coalesce("top", "root").alias("root")), "roots")


def blocked(mixed: DataFrame, block: int = BLOCK) -> DataFrame:
    """Rows (band, key, id, class, lead) of buckets of several classes to the block pairs (i, j) that each row goes to.

    Members outside the leader's class are in the blocks 0..r-1, those of the
    class in r..r+s-1; the latter need not meet each other.
    """
    count = lambda of: F.ceil(F.sum(of.cast("bigint")) / block).cast("int")
    sizes = mixed.groupBy("band", "key").agg(count(F.col("class") != F.col("lead")).alias("r"), count(F.col("class") == F.col("lead")).alias("s"))
    apart = F.col("class") != F.col("lead")
    spread = F.xxhash64("id")
    rows = mixed.join(sizes.where("r > 0"), ["band", "key"])
    rows = rows.withColumn("block", F.when(apart, F.pmod(spread, "r")).otherwise(F.col("r") + F.pmod(spread, "s")).cast("int"))
    other = rows.withColumn("other", F.explode(F.sequence(F.lit(0), F.when(apart, F.col("r") + F.col("s")).otherwise(F.col("r")) - 1)))
    return other.select("id", "class", "band", "key", "block", F.least("block", "other").alias("i"), F.greatest("block", "other").alias("j"))


def class_roots(docs: DataFrame, reps: DataFrame, weights: np.ndarray, threshold: float = THRESHOLD) -> DataFrame:
    """(v, root) of the texts `reps` (id, doc_id, copy, bands, sketch) that have a link; all texts of a class have one root.

    What grows with the corpus is joined by shuffles at every size; hot sides are sorted, so that they can be split.
    """
    keys = reps.select("id", F.posexplode(band_keys()).alias("band", "key"))
    crowded = materialize(keys.groupBy("band", "key").agg(F.count("*").alias("n")).where("n > 1"), "buckets")
    members = materialize(keys.join(crowded.hint("shuffle_hash"), ["band", "key"]), "members")
    central = materialize(members.groupBy("id").agg(F.sum("n").alias("c")), "central")
    own = materialize(reps.join(central.hint("shuffle_hash"), "id").select("id", "doc_id", "copy", "bands", "sketch"), "sketches")
    leaders = materialize(members.join(central, "id").groupBy("band", "key").agg(F.min_by("id", F.struct(-F.col("c"), F.col("id"))).alias("leader")), "leaders")
    led = members.join(leaders, ["band", "key"])
    pairs = materialize(led.where("id != leader").select(F.least("id", "leader").alias("a"), F.greatest("id", "leader").alias("b")).distinct(), "pairs")
    # One row of the table for each text, so that copies don't travel.
    wanted = own.select("id", "doc_id", "copy").hint("shuffle_hash")
    texts = materialize(docs.select("doc_id", named().alias("copy"), "text").join(wanted, ["doc_id", "copy"]).dropDuplicates(["id"]).select("id", "text"), "texts")
    judged = verified(materialize(screened(pairs, own), "near"), texts, weights, threshold)
    roots = materialize(components(judged.where("linked").select("a", "b")), "roots")
    # Buckets of two were settled by their leader.
    mixed = materialize(with_class(with_class(led.where("n > 2"), roots), roots, "leader", "lead").select("id", "class", "band", "key", "lead"), "mixed")
    inside = materialize(blocked(mixed), "inside")
    place, sent = ["band", "key", "i", "j"], own.select("id", "bands", "sketch")
    near = materialize(inside.join(sent, "id").groupBy(*place).applyInArrow(_screen, f"{PLACE}, block int, id long, class long"), "near")
    opened = texts.join(near.select("id").distinct().hint("shuffle_hash"), "id", "left_semi")
    whole = materialize(contents(opened).join(sent, "id"), "contents")
    shared = docs.sparkSession.sparkContext.broadcast(weights)
    links = materialize(near.join(whole, "id").groupBy(*place).applyInArrow(_linker(shared, threshold), "a long, b long"), "links")
    return joined_classes(roots, links)


def placed(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, copy, class_id, n_copies, root) of every row; `root` names its class and is null with doc_id or without words."""
    weights = slot_weights(slot_totals(docs))
    signed = materialize(signatures(docs, weights), "signatures")
    known = signed.where("doc_id is not null and bands is not null")
    one = known.groupBy("copy").agg(F.min("doc_id").alias("doc_id"), F.count("*").alias("n_copies"), F.first("bands").alias("bands"), F.first("sketch").alias("sketch"))
    reps = materialize(one.withColumn("id", F.monotonically_increasing_id()), "copies")
    roots = class_roots(docs, reps, weights, threshold)
    whose = materialize(with_class(reps.select("id", "doc_id", "copy", "n_copies"), roots, as_="root"), "classes")
    heads = whose.groupBy("root").agg(F.min("doc_id").alias("class_id"))
    of = materialize(whose.join(heads, "root").select(F.col("copy").alias("worded"), "root", "class_id", "n_copies"), "classes")
    rows = signed.select("doc_id", "copy", F.when(F.col("doc_id").isNotNull() & F.col("bands").isNotNull(), F.col("copy")).alias("worded"))
    return rows.join(of, "worded", "left").select("doc_id", "copy", F.coalesce("class_id", "doc_id").alias("class_id"), F.coalesce("n_copies", F.lit(1).cast("bigint")).alias("n_copies"), "root")


def classes(docs: DataFrame, threshold: float = THRESHOLD) -> DataFrame:
    """(doc_id, class_id, n_copies) of every row: the smallest doc_id of its class, and the number of exact copies of its text."""
    return placed(docs, threshold).select("doc_id", "class_id", "n_copies")


def keep_one(docs: DataFrame) -> DataFrame:
    """One row of `docs` for each class, one with its smallest doc_id; rows with a null doc_id stay.

    Rows of one doc_id without words are one document.
    """
    heads = placed(docs).where("doc_id = class_id").groupBy("root", "doc_id").agg(F.min("copy").alias("copy"))
    heads = materialize(heads.select("doc_id", "copy").distinct(), "heads")
    rows = docs.where("doc_id is not null").select(F.struct("*").alias("d"), F.col("doc_id").alias("of"), named().alias("copy"))
    kept = rows.join(heads.select(F.col("doc_id").alias("of"), "copy"), ["of", "copy"], "left_semi").dropDuplicates(["of", "copy"])
    return kept.select("d.*").unionByName(docs.where("doc_id is null"))
