"""The uncertain graphs that are derived from the base tables.

Each has a builder (spark, sf_dir) -> (src, dst, p), one row for each undirected
edge with src < dst, and SQL for the same rows. Ids are 2 * key for the left and
2 * key + 1 for the right side of bipartite graphs, else the key itself. Counts
w become probabilities 1 - exp(-w / 2).
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from ..operators.edges import degrees as degrees_of
from ..sources.pins import materialize
from ..sources.tables import scan

#: Word classes that Java, RE2 and Python read alike.
WORD = "[a-z0-9à-ÿ]+"
LONG_WORD = "[a-zà-ÿ]{6,}"


def probability(w: Column) -> Column:
    return F.lit(1.0) - F.exp(-w / F.lit(2.0))


def weighted(pairs: DataFrame) -> DataFrame:
    """Rows (a, b) to edges whose weight is the number of rows."""
    ends = pairs.select(F.least("a", "b").cast("bigint").alias("src"), F.greatest("a", "b").cast("bigint").alias("dst"))
    return ends.groupBy("src", "dst").agg(F.count("*").alias("w")).select("src", "dst", probability(F.col("w")).alias("p"))


def left(key: str) -> Column:
    return F.col(key) * 2


def right(key: str) -> Column:
    return F.col(key) * 2 + 1


def customer_supplier(spark: SparkSession, sf: str) -> DataFrame:
    lines = scan(spark, sf, "lineitem").select("l_orderkey", "l_suppkey")
    orders = scan(spark, sf, "orders").select("o_orderkey", "o_custkey")
    return weighted(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(left("o_custkey").alias("a"), right("l_suppkey").alias("b")))


def returns_1995(spark: SparkSession, sf: str) -> DataFrame:
    lines = scan(spark, sf, "lineitem").where("l_returnflag = 'R'").select("l_orderkey", "l_suppkey")
    orders = scan(spark, sf, "orders").where(F.year("o_orderdate") == 1995).select("o_orderkey", "o_custkey")
    return weighted(lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).select(left("o_custkey").alias("a"), right("l_suppkey").alias("b")))


def part_supplier(spark: SparkSession, sf: str) -> DataFrame:
    return weighted(scan(spark, sf, "lineitem").select(left("l_partkey").alias("a"), right("l_suppkey").alias("b")))


def _together(spark: SparkSession, sf: str, key: str) -> DataFrame:
    own = scan(spark, sf, "lineitem").select("l_orderkey", key).distinct()
    other = own.select(F.col("l_orderkey").alias("o"), F.col(key).alias("b"))
    return weighted(own.join(other, (F.col("l_orderkey") == F.col("o")) & (F.col(key) < F.col("b"))).select(F.col(key).alias("a"), "b"))


def parts_together(spark: SparkSession, sf: str) -> DataFrame:
    return _together(spark, sf, "l_partkey")


def suppliers_together(spark: SparkSession, sf: str) -> DataFrame:
    return _together(spark, sf, "l_suppkey")


def user_key_pairs(events: DataFrame) -> DataFrame:
    k = F.get_json_object("props", "$.k").cast("bigint")
    return events.select((F.col("user_id") * 2).alias("a"), (k * 2 + 1).alias("b")).where("a is not null and b is not null")


def user_key(spark: SparkSession, sf: str) -> DataFrame:
    return weighted(user_key_pairs(scan(spark, sf, "events").select("user_id", "props")))


#: Rows that a block holds at least and at most, blocks that give enough tasks, and rows of a block that are multiplied at once.
SMALL_BLOCK, BLOCK, ENOUGH, SLICE = 512, 16_384, 12, 512
#: Columns of a matrix of zeros and ones that are laid out at a time.
COLUMNS = 4096


def in_blocks(rows: DataFrame, key: str, value: str, products: Callable, least: float, degrees: bool, block: int | None = None) -> DataFrame:
    """All pairs of rows whose product is `least` or more, as (src, dst, w), or with `degrees` only (vertex, deg).

    Rows are dealt to blocks, and every block meets the blocks from its own on, so a row is
    sent once for each block and no pair is shuffled. `products(a, b)` yields (first row of a, matrix) for
    the lists of values of two blocks, some rows of a at a time.
    """
    n = rows.count()
    blocks = max(1, -(-n // block)) if block else max(1, min(-(-n // SMALL_BLOCK), max(-(-n // BLOCK), ENOUGH)))
    own = rows.select(key, value, F.pmod(F.xxhash64(key), F.lit(blocks)).cast("int").alias("own"))
    meets = own.withColumn("with_", F.explode(F.sequence(F.lit(0), F.lit(blocks - 1))))
    keyed = meets.select(F.col(key).cast("bigint").alias("id"), F.col(value).alias("value"), "own", F.least("own", "with_").alias("i"), F.greatest("own", "with_").alias("j"))

    def multiply(key: tuple, batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        i, j = (x.as_py() for x in key)
        table = pa.Table.from_batches(list(batches))
        ids, side = table.column("id").to_numpy(), table.column("own").to_numpy()
        a, b = np.flatnonzero(side == i), np.flatnonzero(side == j)
        u, v = ids[a], ids[b]
        of_u, of_v = np.zeros(len(u), np.int64), np.zeros(len(v), np.int64)
        values = table.column("value").combine_chunks()
        for first, w in products(values.take(pa.array(a)), values.take(pa.array(b))) if len(a) and len(b) else ():
            keep = w >= least
            if i == j:
                keep &= u[first:first + len(w), None] < v
            if degrees:
                of_u[first:first + len(w)] += keep.sum(axis=1)
                of_v += keep.sum(axis=0)
                continue
            x, y = np.nonzero(keep)
            s, t = u[first + x], v[y]
            yield pa.RecordBatch.from_arrays([pa.array(np.minimum(s, t)), pa.array(np.maximum(s, t)), pa.array(w[x, y].astype(np.float64))], ["src", "dst", "w"])
        if degrees:
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([u, v])), pa.array(np.concatenate([of_u, of_v]))], ["vertex", "deg"])

    grouped = keyed.groupBy("i", "j")
    if degrees:
        return grouped.applyInArrow(multiply, "vertex long, deg long").groupBy("vertex").agg(F.sum("deg").alias("deg")).where("deg > 0")
    return grouped.applyInArrow(multiply, "src long, dst long, w double")


def _shared(a: pa.Array, b: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    """Numbers of cells that two lists of cells share."""
    cells = np.unique(np.concatenate([a.flatten().to_numpy(), b.flatten().to_numpy()]))

    def laid(lists: pa.Array, low: int, first: int, last: int) -> np.ndarray:
        own = lists.slice(first, last - first)
        row = np.repeat(np.arange(len(own)), np.asarray(own.value_lengths()))
        at = np.searchsorted(cells, own.flatten().to_numpy()) - low
        inside = (at >= 0) & (at < COLUMNS)
        out = np.zeros((len(own), min(COLUMNS, len(cells) - low)), np.float32)
        out[row[inside], at[inside]] = 1
        return out

    for first in range(0, len(a), SLICE):
        last, w = min(first + SLICE, len(a)), 0
        for low in range(0, len(cells), COLUMNS):
            if first == 0 or len(cells) > COLUMNS:
                right = laid(b, low, 0, len(b))
            w = w + laid(a, low, first, last) @ right.T
        yield first, w


def _cosines(a: pa.Array, b: pa.Array) -> Iterator[tuple[int, np.ndarray]]:
    def unit(lists: pa.Array) -> np.ndarray:
        e = lists.flatten().to_numpy().astype(np.float64).reshape(len(lists), -1)
        return e / np.sqrt((e * e).sum(axis=1, keepdims=True))

    left, right = unit(a), unit(b)
    for first in range(0, len(a), SLICE):
        yield first, np.minimum(left[first:first + SLICE] @ right.T, 1.0)


def _hours(spark: SparkSession, sf: str, degrees: bool, block: int | None = None) -> DataFrame:
    key = F.concat(F.date_format(F.date_trunc("hour", "ts"), "yyyy-MM-dd HH "), F.col("event_type"))
    own = materialize(scan(spark, sf, "events").select(F.col("user_id").alias("a"), key.alias("key")).where("a is not null and key is not null").distinct(), "hours")
    cells = materialize(own.join(_numbered(own, "key"), "key").groupBy("a").agg(F.collect_list("n").alias("cells")), "cells")
    return in_blocks(cells, "a", "cells", _shared, 1, degrees, block)


def users_same_hour(spark: SparkSession, sf: str, block: int | None = None) -> DataFrame:
    """Users by shared (event type, hour). All pairs of a shared hour are edges of the answer, so its size is theirs; they are counted by products of blocks of users."""
    return _hours(spark, sf, False, block).select("src", "dst", probability(F.col("w")).alias("p"))


def similar_vectors(spark: SparkSession, sf: str, least: float = 0.3, block: int | None = None) -> DataFrame:
    """Pairs of cosine `least` or more, exactly, by products of blocks of vectors: for tables of up to some million vectors."""
    rows = scan(spark, sf, "embeddings").select("vec_id", "embedding").where("vec_id is not null and embedding is not null")
    return in_blocks(rows, "vec_id", "embedding", _cosines, least, False, block).withColumnRenamed("w", "p")


def shared_lines(spark: SparkSession, sf: str) -> DataFrame:
    """Documents paired by long lines that 2 to 50 documents hold, with the Jaccard similarity of all their long lines.

    The bound belongs to the definition of this graph: a commoner line is boilerplate and pairs nobody by itself.
    """
    lines = (scan(spark, sf, "documents").select("doc_id", F.explode(F.split("text", "\n", -1)).alias("x"))
             .select("doc_id", F.trim("x").alias("line")).where(F.length("line") >= 20).distinct())
    sizes = lines.groupBy("doc_id").agg(F.count("*").alias("n"))
    common = lines.groupBy("line").agg(F.count("*").alias("c")).where("c between 2 and 50").select("line")
    held = lines.join(common, "line")
    other = held.select(F.col("doc_id").alias("b"), "line")
    shared = held.join(other, "line").where("doc_id < b").select(F.col("doc_id").alias("src"), F.col("b").alias("dst")).groupBy("src", "dst").agg(F.count("*").alias("_"))
    # Similarity counts all long lines, also those that are too common to pair documents.
    near = lines.select(F.col("doc_id").alias("src"), "line").join(shared.select("src", "dst"), "src")
    both = near.join(lines.select(F.col("doc_id").alias("dst"), "line"), ["dst", "line"]).groupBy("src", "dst").agg(F.count("*").alias("m"))
    n1, n2 = sizes.select(F.col("doc_id").alias("src"), F.col("n").alias("n1")), sizes.select(F.col("doc_id").alias("dst"), F.col("n").alias("n2"))
    return both.join(n1, "src").join(n2, "dst").select("src", "dst", (F.col("m") / (F.col("n1") + F.col("n2") - F.col("m"))).alias("p"))


def labelled_lines(spark: SparkSession, sf: str) -> DataFrame:
    known = scan(spark, sf, "labels").select("doc_id").distinct()
    edges = shared_lines(spark, sf)
    return edges.join(known.withColumnRenamed("doc_id", "src"), "src", "left_semi").join(known.withColumnRenamed("doc_id", "dst"), "dst", "left_semi").select("src", "dst", "p")


def _grams(table: DataFrame, key: str) -> DataFrame:
    words = table.select(key, F.regexp_extract_all(F.lower("text"), F.lit(WORD), F.lit(0)).alias("w")).where(F.size("w") >= 5)
    at = words.select(key, "w", F.explode(F.sequence(F.lit(1), F.size("w") - 4)).alias("i"))
    return at.select(key, F.array_join(F.slice("w", F.col("i"), 5), " ").alias("g")).distinct()


def benchmark_overlap(spark: SparkSession, sf: str) -> DataFrame:
    items = _grams(scan(spark, sf, "benchmark"), "item_id")
    sizes = items.groupBy("item_id").agg(F.count("*").alias("n"))
    hits = _grams(scan(spark, sf, "documents").select("doc_id", "text"), "doc_id").join(items, "g").groupBy("doc_id", "item_id").agg(F.count("*").alias("m"))
    a, b = left("doc_id"), right("item_id")
    return hits.join(sizes, "item_id").select(F.least(a, b).alias("src"), F.greatest(a, b).alias("dst"), (F.col("m") / F.col("n")).alias("p"))


def page_links(spark: SparkSession, sf: str) -> DataFrame:
    links = scan(spark, sf, "pages").select("page_id", F.explode(F.regexp_extract_all("html", F.lit('href="([^"]*)"'), F.lit(1))).alias("t"))
    return weighted(links.join(_numbered(links, "t"), "t").select(left("page_id").alias("a"), right("n").alias("b")))


def _numbered(rows: DataFrame, key: str) -> DataFrame:
    """Distinct values of a text column numbered from 1 in binary order, by counts of ranges that are written once, rather than one sort in one task."""
    own = rows.select(key).where(F.col(key).isNotNull()).distinct()
    spread = materialize(own.repartitionByRange(key).withColumn("part", F.spark_partition_id()), "ranges")
    first = spread.groupBy("part").agg(F.count("*").alias("c")).withColumn("base", F.coalesce(F.sum("c").over(Window.orderBy("part").rowsBetween(Window.unboundedPreceding, -1)), F.lit(0)))
    nth = F.row_number().over(Window.partitionBy("part").orderBy(key))
    return spread.join(F.broadcast(first.select("part", "base")), "part").select(key, (F.col("base") + nth).cast("bigint").alias("n"))


def role_words(spark: SparkSession, sf: str) -> DataFrame:
    said = scan(spark, sf, "conversations").select("role", F.explode(F.regexp_extract_all(F.lower("text"), F.lit(LONG_WORD), F.lit(0))).alias("word")).where("role is not null")
    both = said.join(_numbered(said, "word").withColumnRenamed("n", "w"), "word").join(F.broadcast(_numbered(said, "role").withColumnRenamed("n", "r")), "role")
    return weighted(both.select(left("r").alias("a"), right("w").alias("b")))


def nation_trade(spark: SparkSession, sf: str) -> DataFrame:
    lines = scan(spark, sf, "lineitem").where("l_returnflag = 'R' and l_quantity >= 49").select("l_orderkey", "l_suppkey")
    orders = scan(spark, sf, "orders").select("o_orderkey", "o_custkey")
    buyer = scan(spark, sf, "customer").select("c_custkey", F.col("c_nationkey").alias("a"))
    seller = scan(spark, sf, "supplier").select("s_suppkey", F.col("s_nationkey").alias("b"))
    trade = (lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(buyer, F.col("o_custkey") == F.col("c_custkey"))
             .join(seller, F.col("l_suppkey") == F.col("s_suppkey")).where("a <> b"))
    return weighted(trade.select("a", "b"))


BUILDERS = {
    "g_cs": customer_supplier, "g_csr": returns_1995, "g_ps": part_supplier, "g_pp": parts_together, "g_ss": suppliers_together, "g_uk": user_key, "g_uh": users_same_hour,
    "g_em": similar_vectors, "g_doc": shared_lines, "g_lab": labelled_lines, "g_bm": benchmark_overlap, "g_pg": page_links, "g_conv": role_words, "g_nn": nation_trade,
}


def degrees(spark: SparkSession, sf: str, name: str) -> DataFrame:
    """(vertex, deg) of a derived graph; pairs that are made by products of blocks are only counted there."""
    if name == "g_uh":
        return _hours(spark, sf, True)
    return degrees_of(build_graph(spark, sf, name))


def build_graph(spark: SparkSession, sf: str, name: str) -> DataFrame:
    return BUILDERS[name](spark, sf)


def _sql_weighted(pairs: str) -> str:
    return f"SELECT least(a, b)::BIGINT AS src, greatest(a, b)::BIGINT AS dst, 1.0::DOUBLE - exp(-count(*) / 2.0::DOUBLE) AS p FROM ({pairs}) GROUP BY 1, 2"


def _sql_together(key: str) -> str:
    own = f"(SELECT DISTINCT l_orderkey, {key} AS x FROM lineitem)"
    return _sql_weighted(f"SELECT s.x AS a, t.x AS b FROM {own} s JOIN {own} t ON s.l_orderkey = t.l_orderkey AND s.x < t.x")


def _sql_grams(table: str, key: str) -> str:
    gram = " || ' ' || ".join(f"w[i+{j}]" for j in range(5))
    return f"(SELECT DISTINCT {key}, {gram} AS g FROM (SELECT {key}, w, unnest(range(1, len(w) - 3)) AS i FROM (SELECT {key}, regexp_extract_all(lower(text), '{WORD}') AS w FROM {table})))"


_LINES = "(SELECT DISTINCT doc_id, trim(x, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x FROM documents) WHERE length(trim(x, ' ')) >= 20)"
_SHARED = f"""SELECT src, dst, m / (s.n + t.n - m) AS p FROM (
    SELECT src, dst, (SELECT count(*) FROM {_LINES} u JOIN {_LINES} v ON u.line = v.line WHERE u.doc_id = src AND v.doc_id = dst) AS m FROM (
        SELECT DISTINCT u.doc_id AS src, v.doc_id AS dst FROM {_LINES} u JOIN {_LINES} v ON u.line = v.line AND u.doc_id < v.doc_id
        WHERE u.line IN (SELECT line FROM {_LINES} GROUP BY line HAVING count(*) BETWEEN 2 AND 50)))
    JOIN (SELECT doc_id, count(*) AS n FROM {_LINES} GROUP BY doc_id) s ON s.doc_id = src
    JOIN (SELECT doc_id, count(*) AS n FROM {_LINES} GROUP BY doc_id) t ON t.doc_id = dst"""
_COSINE = "list_sum(list_transform(list_zip(s.embedding, t.embedding), lambda z: z[1]::DOUBLE * z[2]::DOUBLE))"
_NORM = "sqrt(list_sum(list_transform({}.embedding, lambda z: z::DOUBLE * z::DOUBLE)))"

SQL = {
    "g_cs": _sql_weighted("SELECT 2 * o_custkey AS a, 2 * l_suppkey + 1 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "g_csr": _sql_weighted("SELECT 2 * o_custkey AS a, 2 * l_suppkey + 1 AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey WHERE l_returnflag = 'R' AND year(o_orderdate) = 1995"),
    "g_ps": _sql_weighted("SELECT 2 * l_partkey AS a, 2 * l_suppkey + 1 AS b FROM lineitem"),
    "g_pp": _sql_together("l_partkey"),
    "g_ss": _sql_together("l_suppkey"),
    "g_uk": _sql_weighted("SELECT 2 * user_id AS a, 2 * (json_extract_string(props, '$.k')::BIGINT) + 1 AS b FROM events"),
    "g_uh": _sql_weighted("""SELECT s.user_id AS a, t.user_id AS b FROM (SELECT DISTINCT user_id, event_type, date_trunc('hour', ts) AS h FROM events) s
        JOIN (SELECT DISTINCT user_id, event_type, date_trunc('hour', ts) AS h FROM events) t ON s.event_type = t.event_type AND s.h = t.h AND s.user_id < t.user_id"""),
    "g_em": f"SELECT s.vec_id AS src, t.vec_id AS dst, least(1.0, {_COSINE} / ({_NORM.format('s')} * {_NORM.format('t')})) AS p FROM embeddings s JOIN embeddings t ON s.vec_id < t.vec_id WHERE {_COSINE} / ({_NORM.format('s')} * {_NORM.format('t')}) >= 0.3",
    "g_doc": _SHARED,
    "g_lab": f"SELECT * FROM ({_SHARED}) WHERE src IN (SELECT doc_id FROM labels) AND dst IN (SELECT doc_id FROM labels)",
    "g_bm": f"""SELECT least(2 * doc_id, 2 * item_id + 1)::BIGINT AS src, greatest(2 * doc_id, 2 * item_id + 1)::BIGINT AS dst, m / n AS p FROM (
        SELECT doc_id, item_id, count(*) AS m FROM {_sql_grams('documents', 'doc_id')} JOIN {_sql_grams('benchmark', 'item_id')} USING (g) GROUP BY ALL)
        JOIN (SELECT item_id, count(*) AS n FROM {_sql_grams('benchmark', 'item_id')} GROUP BY item_id) USING (item_id)""",
    "g_pg": _sql_weighted("SELECT 2 * page_id AS a, 2 * dense_rank() OVER (ORDER BY t) + 1 AS b FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS t FROM pages)"),
    "g_conv": _sql_weighted(f"SELECT 2 * dense_rank() OVER (ORDER BY role) AS a, 2 * dense_rank() OVER (ORDER BY word) + 1 AS b FROM (SELECT role, unnest(regexp_extract_all(lower(text), '{LONG_WORD}')) AS word FROM conversations WHERE role IS NOT NULL)"),
    "g_nn": _sql_weighted("""SELECT c_nationkey AS a, s_nationkey AS b FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey
        JOIN supplier ON l_suppkey = s_suppkey WHERE l_returnflag = 'R' AND l_quantity >= 49 AND c_nationkey <> s_nationkey"""),
}
