"""URL filter: a cascade of Bloom filters over the whole key universe of a corpus.

A rule is a key ``host`` + ``path prefix``. Every URL has a few candidate keys: its host and the
host's parents, each followed by a prefix of its path. Only the shapes that occur in the rule list
are formed (label counts and prefix lengths), so the number of candidates of a URL depends on the
rules and not on the URL. Rules are a short Python list or a table of any length.

The cascade is built over the distinct candidate keys of the corpus, the universe U. Level 0 holds
the listed keys of U, level 1 the unlisted keys that level 0 passes by mistake, level 2 the listed
keys that level 1 passes by mistake, and so on until a level makes no mistake. A key of U is
listed exactly if the first level that refuses it has an odd number (with none refusing: if the
number of levels is odd). Looking a key up is bit arithmetic on literals: no join, no Python.

The verdicts of found keys are a second cascade: over the rules that the corpus can meet, it holds those that block.

Everything is DataFrame expressions. The driver receives the shapes of the rules and the words of the levels only, whose
numbers are checked against ``MAX_SHAPES`` and ``MAX_BITS`` before they are collected. A list whose levels would be larger is
answered by ``semi_join_filter``: exact too, by a shuffle of the distinct hosts and paths.

Defined cases: a null URL, or one without ``://``, has empty host and path, no rule and the default
verdict. Repeated rows give repeated results. An empty table gives no rows; extra columns of the
input are not looked at. Of the rules that fit, the longest wins (characters of host and path
together; then the longer host; then the text itself in byte order). A key that is listed twice blocks if any of
its rules does. Rules with a null are left out.
"""

from __future__ import annotations

import math
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from subspace.runtime import stage

#: Bits of all levels together that may go to the driver and into a plan (1 MB, some 800,000 listed keys).
MAX_BITS = 1 << 23
#: Pairs of label count and prefix length among the rules; each is one candidate key of a URL.
MAX_SHAPES = 1024
UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"


class TooLarge(ValueError):
    """The levels of a cascade would be over ``MAX_BITS``."""


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def key(self) -> str:
        return self.host + self.path


@dataclass(frozen=True)
class Level:
    bits: int
    hashes: int
    salt: int
    words: tuple[int, ...]


@dataclass(frozen=True)
class Cascade:
    levels: tuple[Level, ...]

    def contains(self, key: Column) -> Column:
        """True exactly for the listed keys of the universe the cascade was built on."""
        inside = F.lit(len(self.levels) % 2 == 1)
        for number in reversed(range(len(self.levels))):
            inside = F.when(_passes(self.levels[number], key), inside).otherwise(F.lit(number % 2 == 1))
        return inside


def split_url(url: Column) -> tuple[Column, Column]:
    """Host (ASCII letters lower-cased) and path of a URL, both empty without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, url.substr(at + 3, F.length(url))).otherwise(F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    path = F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)
    return F.coalesce(host, F.lit("")), F.coalesce(path, F.lit(""))


def rule_table(spark, rules: list[Rule] | DataFrame) -> DataFrame:
    """``key, blocks, labels, length`` of the rules, each key once. A table has the columns ``verdict, host, path``."""
    if not isinstance(rules, DataFrame):
        rules = spark.createDataFrame([(r.verdict, r.host, r.path) for r in rules], "verdict string, host string, path string")
    shaped = rules.where("verdict is not null and host is not null and path is not null").select(
        F.concat("host", "path").alias("key"), (F.col("verdict") == "block").alias("blocks"), F.size(F.split("host", r"\.")).alias("labels"), F.length("path").alias("length"))
    return shaped.groupBy("key", "labels", "length").agg(F.max("blocks").alias("blocks"))


def rule_shapes(table: DataFrame) -> list[tuple[int, int]]:
    """Label counts and prefix lengths that occur."""
    shapes = table.select("labels", "length").distinct().limit(MAX_SHAPES + 1).collect()
    if len(shapes) > MAX_SHAPES:
        raise ValueError(f"the rules have more than {MAX_SHAPES} shapes")
    return sorted((r["labels"], r["length"]) for r in shapes)


def candidate_keys(host: Column, path: Column, shapes: list[tuple[int, int]]) -> Column:
    """Array of structs (key, size, hostsize): the keys of the shapes that the rules have."""
    labels = F.split(host, r"\.")
    made = []
    for count, length in shapes:
        parent = F.array_join(F.slice(labels, -count, count), ".")
        fits = (F.size(labels) >= count) & (F.length(path) >= length)
        key = F.concat(parent, F.substring(path, 1, length))
        made.append(F.when(fits, F.struct(key.alias("key"), F.length(key).alias("size"), F.length(parent).alias("hostsize"))))
    return F.array_compact(F.array(*made)) if made else F.array().cast("array<struct<key:string,size:int,hostsize:int>>")


def _positions(level_bits: int, hashes: int, salt: int, key: Column) -> list[Column]:
    """Bit positions of a key: two 64-bit hashes combined, as is usual for Bloom filters."""
    first, second = F.xxhash64(F.lit(2 * salt), key), F.xxhash64(F.lit(2 * salt + 1), key)
    # 31-bit halves keep the sum within a long
    a, b = F.shiftrightunsigned(first, 33), F.shiftrightunsigned(second, 33)
    return [(a + b * F.lit(i)) % F.lit(level_bits) for i in range(hashes)]


def _passes(level: Level, key: Column) -> Column:
    packed = ",".join(map(str, level.words))
    words = F.split(F.lit(packed), ",").cast("array<bigint>")  # folded to one literal by the optimizer
    held = F.lit(True)
    for at in _positions(level.bits, level.hashes, level.salt, key):
        word = F.get(words, F.shiftright(at, 6).cast("int"))
        held = held & (F.call_function("shiftrightunsigned", word, (at % 64).cast("int")).bitwiseAND(F.lit(1).cast("bigint")) == 1)
    return held


def _level(keys: DataFrame, count: int, rate: float, salt: int) -> Level:
    hashes = max(1, round(-math.log2(rate)))
    bits = max(64, -(-math.ceil(count * hashes / math.log(2)) // 64) * 64)
    if bits > MAX_BITS:
        raise TooLarge(f"a level of {bits} bits is over the bound of {MAX_BITS}")
    spots = keys.select(F.explode(F.array(*_positions(bits, hashes, salt, F.col("key")))).alias("at"))
    words = (
        spots.groupBy(F.shiftright("at", 6).cast("int").alias("word"))
        .agg(F.bit_or(F.call_function("shiftleft", F.lit(1).cast("bigint"), (F.col("at") % 64).cast("int"))).alias("value"))
        .collect()
    )  # at most bits / 64 rows, checked above
    filled = [0] * (bits // 64)
    for row in words:
        filled[row["word"]] = row["value"]
    return Level(bits, hashes, salt, tuple(filled))


def flag_universe(universe: DataFrame, listed: DataFrame) -> DataFrame:
    """``key, on_list`` for every ``key`` of the universe, as a table. Listed keys outside the universe are left out, as
    nothing will ask for them."""
    both = universe.select("key", F.lit(False).alias("on_list"), F.lit(True).alias("in_corpus")).unionByName(listed.select("key", F.lit(True).alias("on_list"), F.lit(False).alias("in_corpus")))
    flags = both.where(F.col("key").isNotNull()).groupBy("key").agg(F.max("on_list").alias("on_list"), F.max("in_corpus").alias("in_corpus"))
    return stage(flags.where("in_corpus").select("key", "on_list"), "url-universe")


def build_cascade(universe: DataFrame, listed: DataFrame, *, rate: float = 0.01) -> Cascade:
    """``universe`` and ``listed``: ``key``. Levels after the first let half of the other side pass."""
    return build_levels(flag_universe(universe, listed), rate=rate)


def build_levels(flagged: DataFrame, *, rate: float) -> Cascade:
    """The cascade of a table of ``key, on_list``."""
    levels: list[Level] = []
    keep, other = flagged.where("on_list"), flagged.where("not on_list")
    while True:
        count = keep.count()
        if not count:
            return Cascade(tuple(levels))
        level = _level(keep, count, rate if not levels else 0.5, len(levels))
        levels.append(level)
        if sum(x.bits for x in levels) > MAX_BITS:
            raise TooLarge(f"the levels are over the bound of {MAX_BITS} bits")
        keep, other = other.where(_passes(level, F.col("key"))), keep


def apply_rules(pages: DataFrame, rules: list[Rule] | DataFrame, *, default: str = "allow", rate: float = 0.01) -> DataFrame:
    """``page_id, host, path, rule, verdict`` of every URL."""
    listed = rule_table(pages.sparkSession, rules)
    if isinstance(rules, DataFrame):
        listed = stage(listed, "url-rules")
    host, path = split_url(F.col("url"))
    urls = pages.select("page_id", host.alias("host"), path.alias("path"))
    keys = candidate_keys(F.col("host"), F.col("path"), rule_shapes(listed))
    urls = urls.withColumn("keys", keys)
    universe = urls.select(F.explode("keys").alias("k")).select(F.col("k.key").alias("key")).distinct()
    longest = lambda k: F.struct(k["size"], k["hostsize"], k["key"])
    flagged = flag_universe(universe, listed)
    met = semi_join_filter(listed, flagged.where("on_list")).groupBy("key").agg(F.max("blocks").alias("on_list"))
    try:
        members, blocking = build_levels(flagged, rate=rate), build_levels(stage(met, "met-rules"), rate=rate)
    except TooLarge:
        places = urls.select("host", "path", "keys").distinct()
        asked = places.select("host", "path", F.explode("keys").alias("k")).select("host", "path", longest(F.col("k")).alias("best"), F.col("k.key").alias("key"))
        found = asked.join(met.withColumnRenamed("on_list", "blocks"), "key")
        # kept as a table, so that a hot host's rows can be split
        judged = stage(found.groupBy("host", "path").agg(F.max(F.struct("best", "blocks")).alias("b")).select("host", "path", F.col("b.best.key").alias("rule"), F.col("b.blocks").alias("blocks")), "judged-urls")
        return urls.join(judged, ["host", "path"], "left").select("page_id", "host", "path", "rule", _verdict(F.col("rule"), F.col("blocks"), default))
    best = F.array_max(F.transform(F.filter("keys", lambda k: members.contains(k["key"])), longest))["key"]
    picked = urls.select("page_id", "host", "path", best.alias("rule"))
    return picked.select("*", _verdict(F.col("rule"), blocking.contains(F.col("rule")), default))


def _verdict(rule: Column, blocks: Column, default: str) -> Column:
    return F.when(rule.isNull(), default).when(blocks, "block").otherwise("allow").alias("verdict")


def semi_join_filter(keys: DataFrame, listed: DataFrame) -> DataFrame:
    """Exact membership by a shuffle, for lists whose cascade would be over ``MAX_BITS``."""
    return keys.join(listed.select("key").distinct(), "key", "left_semi")


#: The rules of the registered query.
RULES = [
    Rule("block", "net", "/"),
    Rule("allow", "example.net", "/en/"),
    Rule("block", "example.com", "/de/"),
    Rule("allow", "org", "/fr/"),
]


def op3_url_cascade(spark, sf_dir: str) -> DataFrame:
    """Every URL of ``pages`` judged by the four rules."""
    return apply_rules(spark.read.parquet(f"{sf_dir}/pages.parquet").select("page_id", "url"), RULES)


ORACLE = """
with u as (select page_id, coalesce(substr(url, nullif(instr(url, '://'), 0) + 3), '') as rest from pages),
p as (select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
    regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from u),
r as (select *, case
    when (host = 'example.net' or suffix(host, '.example.net')) and prefix(path, '/en/') then 'example.net/en/'
    when (host = 'example.com' or suffix(host, '.example.com')) and prefix(path, '/de/') then 'example.com/de/'
    when (host = 'org' or suffix(host, '.org')) and prefix(path, '/fr/') then 'org/fr/'
    when (host = 'net' or suffix(host, '.net')) and prefix(path, '/') then 'net/' end as rule from p)
select page_id, host, path, rule,
    case when rule in ('net/', 'example.com/de/') then 'block' else 'allow' end as verdict
from r
"""
