"""Best-fit packing of tokenised documents, improved by swaps between underfull bins.

Only the lengths of the pieces matter for packing, and there are at most
CAPACITY of them. So the instance is the number of pieces of each length, the
solver keeps bins of equal contents as one group with a count, and its work and
memory depend on CAPACITY, not on the number of documents:

1. Best fit, longest first: the pieces of a length go to the bins where they
   leave the least room, whole groups at a time.
2. Local search over the underfull groups: move a piece, exchange one for one,
   or two for one, whenever that raises the sum of squared fills, so that fuller
   bins grow and the emptiest dissolve. Each step takes as many bins of both
   groups as there are.

The result is, for each length, which ranks of its pieces go to which bins. Ranks
come from counts by (length, slice of the id hash) and a row number inside each
such slice, so no length and no document set is gathered in one task.

Defined results: a null text is empty and packs as its end token alone; repeated
rows are documents of their own; other columns are ignored.
"""

from __future__ import annotations

import zlib
from collections import Counter, defaultdict
from collections.abc import Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .store import materialize

CAPACITY = 2048
END_ID = 0
VOCABULARY, RANKS = "byte_bpe_50k.json", "byte_bpe_50k.tiktoken"
SPECIAL = "<|endoftext|>"
#: Pairs of groups that the search may look at; what it bounds is the driver's time, and no piece is left out by it.
LOOKS = 200_000


@lru_cache(maxsize=2)
def _encoder(vocabulary: str | None, ranks: str | None):
    """A function from a text to its ids as little-endian 32-bit words.

    The rank file holds the vocabulary of the JSON file, and its encoder gives the
    same ids in less time; only the name of a special token means more in the latter.
    """
    import base64

    from probcore import _tokenizer_assets
    import tiktoken
    from tokenizers import Tokenizer

    full = Tokenizer.from_file(vocabulary or _tokenizer_assets.path(VOCABULARY))
    with open(ranks or _tokenizer_assets.path(RANKS), "rb") as lines:
        merges = {base64.b64decode(token): int(rank) for token, rank in map(bytes.split, lines)}
    fast = tiktoken.Encoding("ranks", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=merges, special_tokens={}).encode_ordinary

    def encode(text: str) -> bytes:
        if SPECIAL in text:
            return np.asarray(full.encode(text, add_special_tokens=False).ids, "<u4").tobytes()
        return np.asarray(fast(text), "<u4").tobytes()

    return encode


def cut_lengths(n: int, capacity: int = CAPACITY) -> list[int]:
    """Lengths of the pieces of n tokens: the first may be shorter, the others are full."""
    head = n % capacity
    return ([head] if head else []) + [capacity] * (n // capacity)


def tokenised(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str | None = None, ranks: str | None = None) -> DataFrame:
    """doc_id, row, piece, start, length, ids_crc32 of every piece; row tells rows of one doc_id apart."""
    end = np.asarray([END_ID], "<u4").tobytes()

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encode = _encoder(vocabulary, ranks)
        for batch in batches:
            out: list[tuple] = []
            for doc_id, row, text in zip(*(batch.column(c).to_pylist() for c in ("doc_id", "row", "text")), strict=True):
                data, start = encode(text or "") + end, 0
                for piece, length in enumerate(cut_lengths(len(data) // 4, capacity)):
                    out.append((doc_id, row, piece, start, length, zlib.crc32(data[4 * start:4 * (start + length)])))
                    start += length
            cols = list(zip(*out, strict=True)) or [()] * 6
            yield pa.RecordBatch.from_arrays([pa.array(c, t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.int64(), pa.int64(), pa.int64()), strict=True)],
                                             ["doc_id", "row", "piece", "start", "length", "ids_crc32"])

    rows = docs.select("doc_id", F.monotonically_increasing_id().alias("row"), "text")
    return rows.mapInArrow(kernel, "doc_id long, row long, piece int, start long, length long, ids_crc32 long")


class Bins:
    """Groups of bins of equal contents: a sorted tuple of lengths to the number of such bins."""

    def __init__(self, capacity: int):
        self.capacity = capacity
        self.by_room: dict[int, dict[tuple[int, ...], int]] = defaultdict(dict)

    def add(self, content: tuple[int, ...], count: int) -> None:
        if count and content:
            group = self.by_room[self.capacity - sum(content)]
            group[content] = group.get(content, 0) + count

    def take(self, content: tuple[int, ...], count: int) -> None:
        room = self.capacity - sum(content)
        group = self.by_room[room]
        group[content] -= count
        if not group[content]:
            del group[content]
            if not group:
                del self.by_room[room]

    def count(self) -> int:
        return sum(n for g in self.by_room.values() for n in g.values())

    def groups(self) -> list[tuple[tuple[int, ...], int]]:
        return sorted((c, n) for g in self.by_room.values() for c, n in g.items())


def best_fit(lengths: dict[int, int], capacity: int = CAPACITY) -> Bins:
    """Longest first, each piece to the bin that it leaves least room in; equal pieces and equal bins at once."""
    bins = Bins(capacity)
    for length in sorted(lengths, reverse=True):
        left = lengths[length]
        while left:
            room = min((r for r in bins.by_room if r >= length), default=None)
            if room is None:
                per = min(capacity // length, left)
                whole, rest = divmod(left, per)
                bins.add((length,) * per, whole)
                bins.add((length,) * rest, 1)
                break
            content, count = next(iter(bins.by_room[room].items()))
            fit = max(1, min(room // length, left))
            n = min(count, left // fit)
            bins.take(content, n)
            bins.add(content + (length,) * fit, n)
            left -= n * fit
    return bins


def _without(content: tuple[int, ...], *gone: int) -> tuple[int, ...]:
    rest = list(content)
    for x in gone:
        rest.remove(x)
    return tuple(rest)


def _better(a: tuple[int, ...], b: tuple[int, ...], capacity: int) -> tuple[tuple[int, ...], tuple[int, ...]] | None:
    """The change between a fuller bin a and an emptier bin b that raises the sum of squared fills most: what a then holds, and b."""
    room, best, change = capacity - sum(a), 0, None
    gap = sum(a) - sum(b)
    held = Counter(b)
    ones = sorted(held, reverse=True)
    pairs = [(x, y) for i, x in enumerate(ones) for y in ones[i:] if x != y or held[x] > 1]
    for give in [(), *((x,) for x in set(a))]:
        for get in [*((x,) for x in ones), *pairs]:
            d = sum(get) - sum(give)
            # Fills s + d and t - d instead of s and t change the squares by 2 d (d + s - t).
            if 0 < d <= room and 2 * d * (d + gap) > best:
                best, change = 2 * d * (d + gap), (_without(a, *give) + get, _without(b, *get) + give)
    return change


def local_search(bins: Bins, looks: int = LOOKS) -> Bins:
    """Raise the squared fills between underfull bins, from the emptiest giver on, until no change does.

    It ends as well where the bins are as few as their total length allows, which
    no change can better, and after `looks` pairs of groups have been looked at.
    """
    stuck: set[tuple[tuple[int, ...], tuple[int, ...]]] = set()
    total = sum(n * sum(c) for c, n in bins.groups())
    while looks > 0 and bins.count() > -(-total // bins.capacity):
        open_ = [(c, n) for r in sorted((r for r in bins.by_room if r > 0), reverse=True) for c, n in bins.by_room[r].items()]
        found = None
        for b, nb in open_:
            for a, na in open_:
                if (a, b) in stuck or sum(a) < sum(b) or a == b and nb < 2:
                    continue
                looks -= 1
                change = _better(a, b, bins.capacity)
                if change is not None:
                    found = (a, b, nb // 2 if a == b else min(na, nb), change)
                    break
                stuck.add((a, b))
                if looks <= 0:
                    return bins
            if found:
                break
        if not found:
            break
        a, b, n, change = found
        bins.take(a, n)
        bins.take(b, n)
        bins.add(change[0], n)
        bins.add(change[1], n)
    return bins


def solve(lengths: dict[int, int], capacity: int = CAPACITY) -> Bins:
    return local_search(best_fit(lengths, capacity))


def slots(bins: Bins) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, count, first bin, offset): pieces of that length and those ranks lie at the offset of consecutive bins."""
    rank: dict[int, int] = defaultdict(int)
    out, first = [], 0
    for content, count in bins.groups():
        offset = 0
        for length in content:
            out.append((length, rank[length], count, first, offset))
            rank[length] += count
            offset += length
        first += count
    return out


def pack(docs: DataFrame, capacity: int = CAPACITY, vocabulary: str | None = None, ranks: str | None = None) -> DataFrame:
    """doc_id, piece, start, length, ids_crc32, sequence_id, offset of every piece."""
    spark = docs.sparkSession
    slices = max(64, 4 * int(spark.conf.get("spark.sql.shuffle.partitions")))
    pieces = materialize(tokenised(docs, capacity, vocabulary, ranks).withColumn("slice", F.pmod(F.xxhash64("doc_id", "row", "piece"), F.lit(slices)).cast("int")), "pieces")
    counts = materialize(pieces.groupBy("length", "slice").agg(F.count("*").alias("n")), "lengths")
    lengths = {r["length"]: r["n"] for r in counts.groupBy("length").agg(F.sum("n").alias("n")).collect()}
    plan = np.array(slots(solve(lengths, capacity)), np.int64).reshape(-1, 5)
    plan = plan[np.lexsort((plan[:, 1], plan[:, 0]))]
    shared = spark.sparkContext.broadcast(plan)
    before = Window.partitionBy("length").orderBy("slice").rowsBetween(Window.unboundedPreceding, -1)
    offsets = counts.select("length", "slice", F.coalesce(F.sum("n").over(before), F.lit(0)).alias("base"))
    within = Window.partitionBy("length", "slice").orderBy("doc_id", "row", "piece")
    ranked = (pieces.withColumn("nth", F.row_number().over(within) - 1).join(offsets, ["length", "slice"])
              .select("doc_id", "piece", "start", "length", "ids_crc32", (F.col("base") + F.col("nth")).alias("rank")))

    def kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        p = shared.value
        key = p[:, 0] << 48 | p[:, 1]
        for batch in batches:
            rank = batch.column("rank").to_numpy(zero_copy_only=False)
            i = np.searchsorted(key, batch.column("length").to_numpy(zero_copy_only=False) << 48 | rank, "right") - 1
            yield pa.RecordBatch.from_arrays(
                [*(batch.column(c) for c in ("doc_id", "piece", "start", "length", "ids_crc32")), pa.array(p[i, 3] + rank - p[i, 1]), pa.array(p[i, 4])],
                ["doc_id", "piece", "start", "length", "ids_crc32", "sequence_id", "offset"])

    return ranked.mapInArrow(kernel, "doc_id long, piece int, start long, length long, ids_crc32 long, sequence_id long, offset long")
