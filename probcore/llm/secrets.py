"""Incremental secret scan over a ledger of content-addressed blobs.

Every text is a blob named by its SHA-256. The ledger holds the pairs of blob
and rule version that have been scanned, with their findings, so a run scans
only pairs it has not seen, once per blob however many documents carry it, appends
them, and then joins the findings from the ledger back to all documents. A ledger
with a path of its own lives on between runs over later versions of the documents.
All of it is DataFrame functions. The scheme of a url is looked for in 31
characters at most, so long runs of letters cost no more than their length.

Defined results: a null text counts as empty; a document without findings has
zero counts, the hash of "" and empty spans; repeated rows and copies of a text
all get the findings of their blob; other columns are ignored.
"""

from __future__ import annotations

import uuid
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .store import shared_dir


@dataclass(frozen=True)
class Rule:
    """A pattern; of its matches, leftmost and not overlapping, those stay whose group is at least `least` characters long."""

    kind: str
    pattern: str
    group: int = 0
    least: int = 1
    version: int = 1
    base: bool = False

    @property
    def key(self) -> str:
        return f"{self.kind}@{self.version}"


def either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


_NAMES = "|".join(map(either_case, ("password", "passwd", "secret", "token"))) + "|" + either_case("api") + "_?" + either_case("key")

#: The published base kinds in their order, then kinds with a well-known public format.
RULES = (
    Rule("assign", rf"""({_NAMES})["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 2, 8, base=True),
    Rule("access", r"AKIA[A-Z0-9]+", 0, 16, base=True),
    Rule("hex", r"[0-9a-f]+", 0, 32, base=True),
    Rule("private_key", r"-----BEGIN [A-Z ]*PRIVATE KEY-----"),
    Rule("jwt", r"eyJ[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+\.[A-Za-z0-9_-]+", 0, 40),
    Rule("hub_token", r"gh[pousr]_[A-Za-z0-9]+", 0, 40),
    Rule("chat_token", r"xox[abprs]-[A-Za-z0-9-]+", 0, 15),
    Rule("url_login", r"[a-z][a-z0-9+.-]{0,30}://[^\x00-\x20:@/]+:[^\x00-\x20:@/]+@"),
)

HITS = "array<struct<start:bigint,rank:int,stop:bigint>>"


def possible(rule: Rule) -> Column:
    """A cheap test that every text with a finding passes; false for most texts."""
    text = F.col("text")
    if rule.kind == "hex":
        return text.rlike(f"[0-9a-f]{{{rule.least}}}")
    return text.rlike(rule.pattern)


def blobs(docs: DataFrame) -> DataFrame:
    text = F.coalesce(F.col("text"), F.lit(""))
    return docs.select("doc_id", text.alias("text"), F.sha2(text, 256).alias("blob"))


LEDGER = "blob string, rules array<string>, hits array<struct<rule:string,start:bigint,stop:bigint>>"


class Ledger:
    """The scanned pairs in a folder: a row for each blob and run, with the rule versions scanned and what they found.

    Without a path it is a new, empty one in the shared folder. Runs append; a run
    that fails before its rows are written adds nothing and is simply run again.
    """

    def __init__(self, spark: SparkSession, path: str | None = None):
        self.spark, self.path, self.known = spark, path or f"{shared_dir(spark)}/ledger-{uuid.uuid4().hex}", path is not None

    def rows(self) -> DataFrame:
        if self.known:
            place = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
            self.known = place.getFileSystem(self.spark._jsparkSession.sessionState().newHadoopConf()).exists(place)
        return self.spark.read.schema(LEDGER).parquet(self.path) if self.known else self.spark.createDataFrame([], LEDGER)

    def append(self, rows: DataFrame) -> None:
        rows.write.mode("append").parquet(self.path)
        self.known = True


def pending(versions: DataFrame, rules, ledger: DataFrame | None) -> DataFrame:
    """blob, doc_id of one carrier, and the rule versions that the ledger lacks; blobs with none are left out."""
    every = F.array(*[F.lit(r.key) for r in rules])
    seen = versions.groupBy("blob").agg(F.min("doc_id").alias("doc_id")).withColumn("todo", every)
    if ledger is None:
        return seen
    done = ledger.groupBy("blob").agg(F.array_distinct(F.flatten(F.collect_list("rules"))).alias("done"))
    return (seen.join(done, "blob", "left")
            .withColumn("todo", F.when(F.col("done").isNull(), every).otherwise(F.array_except(every, "done")))
            .where(F.size("todo") > 0).drop("done"))


def scan(contents: DataFrame, rules=RULES) -> DataFrame:
    """blob, rule, start, rank, stop for rows (blob, text, todo): positions in code points, stop exclusive."""
    found = []
    for rank, rule in enumerate(rules):
        due = F.array_contains("todo", rule.key) & possible(rule)
        pattern = F.lit(rule.pattern)
        found.append(F.struct(
            F.lit(rank).alias("rank"),
            F.when(due, F.regexp_extract_all("text", pattern, F.lit(0))).alias("m"),
            F.when(due, F.split("text", rule.pattern, -1)).alias("gap")))
    one = contents.select("blob", F.explode(F.filter(F.array(*found), lambda x: F.size(x["m"]) > 0)).alias("f"))
    each = one.select("blob", F.col("f.rank").alias("rank"), F.posexplode(F.arrays_zip(
        F.col("f.m").alias("m"), F.slice(F.col("f.gap"), 1, F.size("f.m")).alias("gap"))).alias("n", "z"))
    order = Window.partitionBy("blob", "rank").orderBy("n").rowsBetween(Window.unboundedPreceding, 0)
    at = each.select("blob", "rank", F.col("z.*"), "n").withColumn(
        "stop", F.sum(F.length("gap") + F.length("m")).over(order))
    keep = F.lit(False)
    for rank, rule in enumerate(rules):
        secret = F.regexp_extract("m", rule.pattern, rule.group) if rule.group else F.col("m")
        keep = keep | ((F.col("rank") == rank) & (F.length(secret) >= rule.least))
    rule_of = F.element_at(F.array(*[F.lit(r.key) for r in rules]), F.col("rank") + 1)
    return at.where(keep).select("blob", rule_of.alias("rule"), (F.col("stop") - F.length("m")).alias("start"), "rank", "stop").distinct()


def unseen(docs: DataFrame, rules=RULES, ledger: DataFrame | None = None) -> DataFrame:
    """Ledger rows for the pairs of blob and rule version that `ledger` lacks, each blob scanned once."""
    versions = blobs(docs)
    todo = pending(versions, rules, ledger)
    # Carriers are met by a hash of their id, so that a null one has a key too, and rows that repeat a carrier are already together.
    mark = F.xxhash64("doc_id").alias("carrier")
    wanted = todo.select("blob", mark, "todo")
    contents = versions.select("blob", mark, "text").join(wanted, ["blob", "carrier"]).dropDuplicates(["blob", "carrier"]).select("blob", "text", "todo")
    found = scan(contents, rules).groupBy("blob").agg(F.sort_array(F.collect_set(F.struct("rule", "start", "stop"))).alias("hits"))
    none = F.array().cast("array<struct<rule:string,start:bigint,stop:bigint>>")
    return todo.select("blob", F.col("todo").alias("rules")).join(found, "blob", "left").select("blob", "rules", F.coalesce("hits", none).alias("hits"))


def scan_documents(docs: DataFrame, rules=RULES, ledger: Ledger | None = None) -> DataFrame:
    """(doc_id, blob, hits) of every row: what the ledger lacks is scanned and appended, then findings are joined back from it."""
    ledger = ledger or Ledger(docs.sparkSession)
    ledger.append(unseen(docs, rules, ledger.rows() if ledger.known else None))
    rank_of = F.element_at(F.create_map(*[x for i, r in enumerate(rules) for x in (F.lit(r.key), F.lit(i))]), F.col("h.rule"))
    known = (ledger.rows().where(F.size("hits") > 0).select("blob", F.explode("hits").alias("h")).where(F.col("h.rule").isin([r.key for r in rules]))
             .select("blob", F.struct(F.col("h.start").alias("start"), rank_of.alias("rank"), F.col("h.stop").alias("stop")).alias("hit")))
    by_blob = known.groupBy("blob").agg(F.sort_array(F.collect_set("hit")).cast(HITS).alias("hits"))
    return blobs(docs).select("doc_id", "blob").join(by_blob, "blob", "left").select("doc_id", "blob", F.coalesce("hits", F.array().cast(HITS)).alias("hits"))


def spelled(hits: Column, rules=RULES) -> Column:
    kinds = F.array(*[F.lit(r.kind) for r in rules])
    return F.array_join(F.transform(hits, lambda h: F.concat_ws(":", F.element_at(kinds, h["rank"] + 1), h["start"], h["stop"])), ",")


def digest(docs: DataFrame, rules=RULES, ledger: Ledger | None = None) -> DataFrame:
    """The counts and digests asked of the query, one row per document."""
    found = scan_documents(docs, rules, ledger)
    base = [i for i, r in enumerate(rules) if r.base]
    count = lambda i: F.size(F.filter("hits", lambda h: h["rank"] == i)).cast("bigint")
    return found.select(
        "doc_id", *[count(i).alias(f"n_{rules[i].kind}") for i in base],
        F.sha2(spelled(F.filter("hits", lambda h: h["rank"].isin(base)), rules), 256).alias("base_sha256"),
        spelled(F.col("hits"), rules).alias("spans"))


def redact(docs: DataFrame, rules=RULES, mark: str = "[REDACTED]", ledger: Ledger | None = None) -> DataFrame:
    """The documents with every found span replaced by `mark`, and n_chars as long as the new text.

    Overlapping spans become one mark. Documents without findings are unchanged.
    """
    found = scan_documents(docs, rules, ledger)
    cuts = found.where(F.size("hits") > 0).groupBy("blob").agg(F.first("hits").alias("hits"))
    text = F.col("d.text")
    state = "struct<at:bigint,out:array<string>>"
    zero = F.struct(F.lit(0).cast("bigint").alias("at"), F.array().cast("array<string>").alias("out"))

    def step(s: Column, h: Column) -> Column:
        piece = F.substring(text, (s["at"] + 1).cast("int"), (h["start"] - s["at"]).cast("int"))
        apart = F.struct(h["stop"].alias("at"), F.concat(s["out"], F.array(F.concat(piece, F.lit(mark)))).alias("out")).cast(state)
        joined = F.struct(F.greatest(h["stop"], s["at"]).alias("at"), s["out"].alias("out")).cast(state)
        return F.when((h["start"] >= s["at"]), apart).otherwise(joined)

    def close(s: Column) -> Column:
        return F.concat(F.array_join(s["out"], ""), F.substring(text, (s["at"] + 1).cast("int"), F.length(text)))

    named = docs.select(F.struct("*").alias("d"), F.sha2(F.coalesce(F.col("text"), F.lit("")), 256).alias("blob"))
    joined = named.join(cuts, "blob", "left")
    clean = F.col("hits").isNull()
    out = joined.withColumn("new", F.when(clean, text).otherwise(F.aggregate("hits", zero.cast(state), step, close)))
    cols = {"text": F.col("new"), "n_chars": F.when(clean, F.col("d.n_chars")).otherwise(F.length("new")) if "n_chars" in docs.columns else None}
    return out.select(*[(cols[c].cast(t) if c in cols else F.col(f"d.`{c}`")).alias(c) for c, t in docs.dtypes])


def oracle_sql(rules=RULES) -> str:
    parts, arms = [], []
    for rank, r in enumerate(rules):
        p = r.pattern.replace("'", "''")
        secret = f"regexp_extract(m, '{p}', {r.group})" if r.group else "m"
        parts.append(f"k{rank} AS (SELECT blob, regexp_extract_all(text, '{p}') AS ms, string_split_regex(text, '{p}') AS gs FROM b WHERE regexp_matches(text, '{p}'))")
        arms.append(f"""SELECT blob, {rank} AS rank, '{r.kind}' AS kind, start, start + length(m) AS stop FROM (
            SELECT blob, ms[i] AS m, list_sum(list_transform(gs[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(ms[1:i-1], lambda x: length(x))), 0) AS start
            FROM (SELECT blob, ms, gs, unnest(range(1, len(ms) + 1)) AS i FROM k{rank})) WHERE length({secret}) >= {r.least}""")
    base = ", ".join(str(i) for i, r in enumerate(rules) if r.base)
    spell = lambda cond: f"coalesce(string_agg(concat(kind, ':', start::BIGINT, ':', stop::BIGINT), ',' ORDER BY start, rank) {cond}, '')"
    counts = ", ".join(f"coalesce(n_{r.kind}, 0) AS n_{r.kind}" for r in rules if r.base)
    sums = ", ".join(f"count(*) FILTER (rank = {i}) AS n_{r.kind}" for i, r in enumerate(rules) if r.base)
    return f"""
    WITH d AS (SELECT doc_id, coalesce(text, '') AS text, sha256(coalesce(text, '')) AS blob FROM documents),
    b AS (SELECT blob, min(text) AS text FROM d GROUP BY blob),
    {', '.join(parts)},
    f AS ({' UNION ALL '.join(arms)}),
    g AS (SELECT blob, {sums}, {spell(f'FILTER (rank IN ({base}))')} AS base, {spell('')} AS spans FROM f GROUP BY blob)
    SELECT doc_id, {counts}, sha256(coalesce(base, '')) AS base_sha256, coalesce(spans, '') AS spans FROM d LEFT JOIN g USING (blob)"""
