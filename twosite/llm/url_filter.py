"""URL filter on native expressions only: prefix rules, then a blocked Bloom filter over listed canonical URLs.

A list entry is a canonical URL without scheme: `host/path`, or `host/` for a whole site. A page looks up its own canonical URL
and the site entries of its host and of each parent domain. The look-ups go through a blocked Bloom filter (one 256-bit
block per key, eight bits set in it, one in each 32-bit lane), a value of fixed size, inside the scan. Only possible hits reach the exact hash join, which removes
false positives. The urls that it finds make a second filter: pages that it rules out get their verdict where they were read, and only the rest is shuffled, to a join with these urls.

Defined results: a null url, or one without `://`, has an empty host and path, fits no rule and is allowed; repeated
rows each get the verdict; an empty list blocks nothing; columns of `pages` other than the id and the url are not read.
"""

from __future__ import annotations

from collections.abc import Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from twosite.llm.common import cut, table

#: Filter size in blocks of 32 bytes: 512 KB whatever the list's length; 300,000 entries keep it near 1 % false positives, more make it less selective, never wrong.
BLOCKS = 1 << 14

_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"

#: Fixed values of the contract: verdict, host, path.
RULES = (
    ("allow", "org", "/"),
    ("block", "example.org", "/es/"),
    ("block", "example.org", "/en/1"),
    ("allow", "com", "/fr/"),
    ("block", "com", "/de/"),
)
#: Sites that the production list names: known families of spam and advert hosts under each of the public example domains.
FAMILIES = ("spam-farm", "cheap-pills", "casino-win", "free-bets", "ads-track", "adult-x")
LISTED = tuple(f"{family}.example.{top}/" for family in FAMILIES for top in ("com", "net", "org"))


def url_parts(url: Column) -> tuple[Column, Column]:
    """Host and path of a url."""
    at = F.instr(url, "://")
    rest = F.coalesce(F.when(at > 0, F.substr(url, at + 3, F.length(url))), F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), _UPPER, _LOWER)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def canonical(host: Column, path: Column) -> Column:
    """Host without port and one leading `www.`, and path without index page, `.html` and closing slash; case of the path is kept."""
    bare = F.regexp_replace(F.regexp_replace(host, r":[0-9]*$", ""), r"^www\.", "")
    tail = F.regexp_replace(F.regexp_replace(path, r"(/index)?\.html?$", ""), r"/+$", "")
    return F.concat(bare, F.when(tail == "", "/").otherwise(tail))


def lookups(host: Column, path: Column) -> Column:
    """Keys under which a page may be listed: its canonical URL, its site and all sites above."""
    bare = F.regexp_replace(host, r":[0-9]*$", "")
    labels = F.split(bare, r"\.")
    sites = F.transform(labels, lambda x, i: F.concat(F.array_join(F.slice(labels, i + 1, F.size(labels)), "."), F.lit("/")))
    return F.array_distinct(F.concat(F.array(canonical(host, path)), sites))


def block_of(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(blocks)).cast("int")


def lanes_of(key: Column) -> list[tuple[int, Column]]:
    """For each of four 64-bit words of a block, the mask of the two bits that a key sets in it."""
    h = F.hash(key)
    out = []
    for word in range(4):
        low, high = (F.pmod(F.hash(h, F.lit(2 * word + i)), F.lit(32)) for i in (0, 1))
        bit = lambda place: F.call_function("shiftleft", F.lit(1).cast("long"), place)
        out.append((word, bit(low).bitwiseOR(bit(high + 32))))
    return out


def blocked_bloom(listed: DataFrame, blocks: int = BLOCKS) -> DataFrame:
    """One row with the filter's words, four longs a block. Partial ORs come before the shuffle; the value's size is fixed by `blocks`."""
    words = listed.select(block_of(F.col("key"), blocks).alias("block"), F.explode(F.array(*[F.struct(F.lit(w).alias("w"), m.alias("m")) for w, m in lanes_of(F.col("key"))])).alias("x"))
    words = words.groupBy((F.col("block") * 4 + F.col("x.w")).alias("word")).agg(F.bit_or("x.m").alias("bits"))
    every = listed.sparkSession.range(4 * blocks).join(words, F.col("id") == F.col("word"), "left").select("id", F.coalesce("bits", F.lit(0).cast("long")).alias("bits"))
    return every.agg(F.transform(F.array_sort(F.collect_list(F.struct("id", "bits"))), lambda x: x["bits"]).alias("words"))


def might_hold(words: Column, key: Column, blocks: int = BLOCKS) -> Column:
    base = block_of(key, blocks) * 4
    test = F.lit(True)
    for word, mask in lanes_of(key):
        test = test & (F.get(words, base + word).bitwiseAND(mask) == mask)
    return test


def fitting_rule(host: Column, path: Column, rules: Sequence[tuple[str, str, str]]) -> tuple[Column, Column]:
    """Name and verdict of the longest rule that fits; null where none does."""
    name = verdict = None
    for kind, site, prefix in sorted(rules, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2])):
        fits = ((host == site) | host.endswith("." + site)) & path.startswith(prefix)
        name = F.when(fits, site + prefix) if name is None else name.when(fits, site + prefix)
        verdict = F.when(fits, kind) if verdict is None else verdict.when(fits, kind)
    empty = F.lit(None).cast("string")
    return (empty, empty) if name is None else (name, verdict)


def filter_urls(pages: DataFrame, listed: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES, blocks: int = BLOCKS, id_col: str = "page_id", url_col: str = "url") -> DataFrame:
    """One row per page: id, host, path, rule, listed (exact), verdict. `listed` has a column `key` of canonical URLs without scheme."""
    host, path = url_parts(F.col(url_col))
    rows = pages.select(F.col(id_col).alias("page_id"), host.alias("host"), path.alias("path"))
    listed = listed.select(F.col("key")).where("key is not null").distinct()
    # A row of fixed size at most; the scalar subquery hands it to every task once.
    words = blocked_bloom(listed, blocks).scalar()
    keys = rows.select("host", "path", F.explode(lookups(F.col("host"), F.col("path"))).alias("key")).where(might_hold(words, F.col("key"), blocks))
    found = keys.distinct().join(listed, "key", "left_semi").select("host", "path").distinct()
    hits = cut(found.select("host", "path", F.xxhash64("host", "path").alias("k"), F.lit(True).alias("listed")))
    # As a generator's output the key is computed once for all tests of it.
    named = rows.select("*", F.explode(F.array(F.xxhash64("host", "path"))).alias("k"))
    touched = _touched(hits, blocks)
    met = named.where(touched).join(hits.drop("k"), ["host", "path"], "left")
    judged = named.where(~touched).select("page_id", "host", "path", F.lit(None).cast("boolean").alias("listed")).unionByName(met.select("page_id", "host", "path", "listed"))
    rule, verdict = fitting_rule(F.col("host"), F.col("path"), rules)
    return judged.select(
        F.col("page_id").alias(id_col), "host", "path", rule.alias("rule"), F.coalesce("listed", F.lit(False)).alias("listed"),
        F.coalesce(verdict, F.when(F.col("listed"), "block"), F.lit("allow")).alias("verdict"),
    )


def _touched(hits: DataFrame, blocks: int) -> Column:
    """Predicate on a column `k`: it may be among the column `k` of `hits`."""
    words = blocked_bloom(hits.select(F.col("k").alias("key")), blocks).scalar()
    return F.coalesce(might_hold(words, F.col("k"), blocks), F.lit(True))


def op9_url_bloom(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Verdict for every page under the fixed rules and the listed sites."""
    listed = spark.createDataFrame([(x,) for x in LISTED], "key string")
    return filter_urls(table(spark, sf_dir, "pages"), listed).select("page_id", "host", "path", "rule", "verdict")


_SQL_RULES = sorted(RULES, key=lambda r: (-len(r[1] + r[2]), r[1] + r[2]))
_FITS = [(f"((host = '{s}' or ends_with(host, '.{s}')) and starts_with(path, '{p}'))", s + p, v) for v, s, p in _SQL_RULES]
ORACLE = f"""
with cutted as (
  select page_id, case when position('://' in url) > 0 then substr(url, position('://' in url) + 3) else '' end as rest from pages
), parts as (
  select page_id, translate(regexp_extract(rest, '^([^/?#]*)', 1), '{_UPPER}', '{_LOWER}') as host, regexp_extract(rest, '^[^/?#]*([^?#]*)', 1) as path from cutted
), ruled as (
  select page_id, host, path,
    case {' '.join(f"when {f} then '{n}'" for f, n, _ in _FITS)} end as rule,
    case {' '.join(f"when {f} then '{v}'" for f, _, v in _FITS)}
      when {' or '.join(f"host = '{x[:-1]}' or ends_with(host, '.{x[:-1]}')" for x in LISTED)} then 'block' else 'allow' end as verdict
  from parts
)
select page_id, host, path, rule, verdict from ruled
"""
