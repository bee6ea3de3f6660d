"""URL verdicts from prefix rules and an exact Bloom filter cascade.

The cascade is built over the complete set of hosts in the corpus. Level 0
encodes the listed hosts, level 1 the unlisted hosts that level 0 lets through
by mistake, level 2 the listed hosts that level 1 lets through, and so on until
a level has no mistakes left. For every host of the universe the first level
that misses it decides membership exactly, so judging a URL needs no join. A
list too large for one constant is cut by a hash of the host: each part has a
cascade of its own, and the rows of a part meet its constants only.

Everything on the main path is a DataFrame function: bit positions come from
xxhash64, a level is a bit_or aggregate, and a probe reads a constant array.

Defined results: a null url or one without "://" has host and path "" and no
rule; repeated rows give repeated rows; an empty table gives an empty result;
other columns of the input are ignored.
"""

from __future__ import annotations

import json
import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .store import materialize

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Action, host, path of the published rule list.
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)

#: Host labels of advertising and tracking servers; a host with such a label is listed.
LISTED_LABEL = r"(^|[.-])(ads?|adserver|banners?|click|doubleclick|pixel|track|tracker|tracking|telemetry)([.-]|$)"

BITS_PER_KEY = 12
HASHES = 6
#: A level is sent to every task as a constant, so its size has a ceiling; a longer list is cut into parts.
MAX_LEVEL_BITS = 1 << 26


def host_of(url: Column) -> Column:
    rest = _after_scheme(url)
    return F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)


def path_of(url: Column) -> Column:
    return F.regexp_extract(_after_scheme(url), r"^[^/?#]*([^?#]*)", 1)


def _after_scheme(url: Column) -> Column:
    at = F.locate("://", url)
    return F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))


def fits(host: Column, path: Column, rule_host: str, rule_path: str) -> Column:
    return ((host == rule_host) | host.endswith("." + rule_host)) & path.startswith(rule_path)


def longest_rule(host: Column, path: Column, rules=RULES) -> Column:
    """struct(rule, action) of the longest rule that fits, or null. Meant for lists of up to some hundred rules."""
    out = None
    for action, rule_host, rule_path in sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2])):
        hit = F.struct(F.lit(rule_host + rule_path).alias("rule"), F.lit(action).alias("action"))
        cond = fits(host, path, rule_host, rule_path)
        out = F.when(cond, hit) if out is None else out.when(cond, hit)
    return out if out is not None else F.lit(None).cast("struct<rule:string,action:string>")


@dataclass(frozen=True)
class Level:
    index: int
    bits: int
    words: tuple[int, ...]

    def positions(self, key: Column) -> list[Column]:
        return _positions(key, self.index, self.bits)

    def holds(self, key: Column) -> Column:
        # A constant JSON text folds into one literal array, read in place by every probe.
        words = F.from_json(F.lit(json.dumps(list(self.words))), "array<bigint>")
        out = F.lit(True)
        for p in self.positions(key):
            word = F.get(words, F.shiftright(p, 6).cast("int"))
            out = out & (_shift_right(word, p).bitwiseAND(F.lit(1)) != 0)
        return out


def _shift_right(word: Column, position: Column) -> Column:
    return F.call_function("shiftrightunsigned", word, position.bitwiseAND(F.lit(63)).cast("int"))


def _positions(key: Column, level: int, bits: int) -> list[Column]:
    return [F.pmod(F.xxhash64(key, F.lit(level), F.lit(j)), F.lit(bits).cast("bigint")) for j in range(HASHES)]


def build_level(keys: DataFrame, index: int, count: int) -> Level:
    """The filter of one level; `keys` has one column `key` with `count` rows. What is collected is bits/64 numbers at most."""
    bits = 64 * max(1, math.ceil(count * BITS_PER_KEY / 64))
    at = keys.select(F.explode(F.array(*_positions(F.col("key"), index, bits))).alias("p"))
    words = at.groupBy(F.shiftright("p", 6).cast("int").alias("word")).agg(
        F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), F.col("p").bitwiseAND(F.lit(63)).cast("int"))).alias("bits"))
    dense = [0] * (bits // 64)
    for row in words.collect():
        dense[row["word"]] = row["bits"]
    return Level(index, bits, tuple(dense))


def build_cascade(universe: DataFrame) -> list[Level]:
    """Levels for a universe of distinct rows (key, listed boolean)."""
    levels: list[Level] = []
    inside, outside = universe.where("listed").select("key"), universe.where("not listed").select("key")
    while (count := inside.count()) > 0:
        level = build_level(inside, len(levels), count)
        levels.append(level)
        inside, outside = outside.where(level.holds(F.col("key"))), inside
    return levels


def listed_by(levels: list[Level], key: Column) -> Column:
    """Exact membership for any key of the universe: the first level that misses it tells the side."""
    out = F.lit(len(levels) % 2 == 1)
    for level in reversed(levels):
        out = F.when(~level.holds(key), F.lit(level.index % 2 == 1)).otherwise(out)
    return out


def parts_for(listed: int, unlisted: int) -> int:
    """How many parts keep every level under the ceiling.

    Level 0 has the listed keys and level 1 the unlisted ones that it lets through,
    one in 270; later levels are smaller. A part gets half of the ceiling on average.
    """
    most = max(listed, math.ceil(unlisted / 200))
    return 1 if most * BITS_PER_KEY <= MAX_LEVEL_BITS else max(1, min(listed, math.ceil(2 * most * BITS_PER_KEY / MAX_LEVEL_BITS)))


def marked(rows: DataFrame, universe: DataFrame, parts: int) -> DataFrame:
    """`rows` (with host) and whether their host is listed in `universe` (key, listed), by a cascade for each part.

    Rows are never shuffled, so a hot host stays spread: they are written once in
    the order of their part within each task, and each part reads its own stretches.
    """
    if parts == 1:
        return rows.withColumn("listed", listed_by(build_cascade(universe), F.col("host")))
    dealt = lambda df, of: materialize(df.withColumn("part", F.pmod(F.xxhash64(of, F.lit(-1)), F.lit(parts)).cast("int")).sortWithinPartitions("part"), "dealt")
    keys, own, out = dealt(universe, "key"), dealt(rows, "host"), None
    for part in range(parts):
        levels = build_cascade(keys.where(F.col("part") == part))
        one = materialize(own.where(F.col("part") == part).drop("part").withColumn("listed", listed_by(levels, F.col("host"))), "marked")
        out = one if out is None else out.unionByName(one)
    return out


def judge(pages: DataFrame, rules=RULES, listed_label: str = LISTED_LABEL) -> DataFrame:
    """page_id, host, path, rule, verdict for every row of `pages`."""
    rows = pages.select("page_id", host_of(F.col("url")).alias("host"), path_of(F.col("url")).alias("path")).fillna("", ["host", "path"])
    universe = materialize(rows.groupBy(F.col("host").alias("key")).agg(F.first(F.col("host").rlike(listed_label)).alias("listed")), "hosts")
    hosts, listed = universe.agg(F.count("*"), F.count_if("listed")).first()
    hit = longest_rule(F.col("host"), F.col("path"), rules)
    return marked(rows, universe, parts_for(listed, hosts - listed)).withColumn("hit", hit).select(
        "page_id", "host", "path", F.col("hit.rule").alias("rule"),
        F.coalesce(F.col("hit.action"), F.when(F.col("listed"), "block").otherwise("allow")).alias("verdict"))


def oracle_sql(rules=RULES, listed_label: str = LISTED_LABEL) -> str:
    ordered = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
    cond = lambda h, p: f"(host = '{h}' OR ends_with(host, '.{h}')) AND starts_with(path, '{p}')"
    rule = " ".join(f"WHEN {cond(h, p)} THEN '{h}{p}'" for _, h, p in ordered)
    action = " ".join(f"WHEN {cond(h, p)} THEN '{a}'" for a, h, p in ordered)
    return f"""
    WITH r AS (SELECT page_id, CASE WHEN url IS NULL OR instr(url, '://') = 0 THEN '' ELSE substr(url, instr(url, '://') + 3) END AS rest FROM pages),
    h AS (SELECT page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), '{UPPER}', '{LOWER}') AS host,
                 regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) AS path FROM r)
    SELECT page_id, host, path, CASE {rule} END AS rule,
           CASE {action} WHEN regexp_matches(host, '{listed_label}') THEN 'block' ELSE 'allow' END AS verdict FROM h"""
