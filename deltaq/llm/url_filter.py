"""URL filter: domain rules, and a list of canonical URLs behind a blocked Bloom filter.

The filter is a table of blocks of ``LANES`` 64-bit words.  A canonical URL picks one
block and sets one bit in each lane, so building is one ``bit_or`` aggregation and
probing is one equi-join by block followed by bit tests, all in the JVM.  What passes
goes to an exact join on the canonical URL, which removes the false positives.

The list may hold any number of URLs.  The block table is sent to every task only while
``BROADCAST_BYTES`` bounds its size; beyond it both joins are ordinary shuffled joins,
where Spark splits skewed partitions at run time.

Defined results: a null URL, or one without ``://``, has empty host and path and is
allowed unless the list holds the empty URL; repeated rows are judged alike; an empty
list or page table gives plain rule verdicts or no rows; other columns are kept out.
"""

from __future__ import annotations

from collections.abc import Sequence
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: (verdict, host suffix, path prefix); fixed values of the production rules.
RULES = (("block", "net", "/"), ("allow", "example.net", "/en/"), ("block", "example.com", "/de/"), ("allow", "org", "/fr/"))
#: Host labels whose URLs make up the production list; fixed values.
LISTED_LABELS = ("casino-win", "free-bets", "ads-track", "spam-farm", "cheap-pills")
#: Query parameters that do not change the page; fixed values.
TRACKING = r"&(utm_[a-z]+|ref|gclid|fbclid)=[^&]*"

LANES = 8
BITS_PER_URL = 16
BROADCAST_BYTES = 32 << 20


def host(url: Column) -> Column:
    """What follows the first ``://`` up to ``/``, ``?``, ``#`` or the end, A-Z in lower case."""
    at = F.instr(url, "://")
    part = F.regexp_extract(F.substring(url, at + 3, F.length(url)), r"^([^/?#]*)", 1)
    return F.when(F.coalesce(at, F.lit(0)) > 0, F.translate(part, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")).otherwise(F.lit(""))


def path(url: Column) -> Column:
    """What follows the host up to ``?``, ``#`` or the end."""
    at = F.instr(url, "://")
    part = F.regexp_extract(F.substring(url, at + 3, F.length(url)), r"^[^/?#]*([^?#]*)", 1)
    return F.when(F.coalesce(at, F.lit(0)) > 0, part).otherwise(F.lit(""))


def canonical(url: Column) -> Column:
    """One spelling for a page: host and path without scheme, default port, closing slashes,
    index page, fragment and tracking parameters; other parameters stay in their order."""
    query = F.concat(F.lit("&"), F.regexp_extract(url, r"^[^?#]*\?([^#]*)", 1))
    kept = F.regexp_replace(F.regexp_replace(F.regexp_replace(query, TRACKING, ""), r"&+", "&"), r"^&|&\z", "")
    place = F.concat(F.regexp_replace(host(url), r":(80|443)\z", ""), F.regexp_replace(path(url), r"(/index\.html?)?/*\z", ""))
    return F.coalesce(F.when(kept == "", place).otherwise(F.concat(place, F.lit("?"), kept)), F.lit(""))


def rule_of(rules: Sequence[tuple[str, str, str]], host_: Column, path_: Column) -> Column:
    """The longest rule that fits (null: none), as a struct of name and verdict."""
    first = sorted(rules, key=lambda r: (-len(r[1] + r[2]), r))
    out = F.lit(None).cast("struct<rule:string,verdict:string>")
    for verdict, name, prefix in reversed(first):
        fits = ((host_ == name) | host_.endswith("." + name)) & path_.startswith(prefix)
        out = F.when(fits, F.struct(F.lit(name + prefix).alias("rule"), F.lit(verdict).alias("verdict"))).otherwise(out)
    return out


def _block(key: Column, blocks: int) -> Column:
    return F.pmod(F.xxhash64(key), F.lit(blocks))


def _bit(lane: int, column: str) -> str:
    return f"cast(pmod(xxhash64({lane}, `{column}`), 64) as int)"


class BlockedBloom:
    """A Bloom filter whose bits for one key lie in one block."""

    def __init__(self, keys: DataFrame, column: str, bits_per_key: int = BITS_PER_URL):
        self.n = keys.count()
        self.blocks = max(1, -(-self.n * bits_per_key // (64 * LANES)))
        key = F.col(column)
        lanes = [F.expr(f"bit_or(shiftleft(1L, {_bit(lane, column)}))").alias(f"lane{lane}") for lane in range(LANES)]
        self.table = keys.groupBy(_block(key, self.blocks).alias("block")).agg(*lanes)

    @property
    def bytes(self) -> int:
        return self.blocks * 8 * (LANES + 1)

    def flagged(self, df: DataFrame, column: str, flag: str = "possible") -> DataFrame:
        """The rows with a flag: whether the filter may hold the key.  It is true for all
        that the filter holds, and for few others."""
        side = F.broadcast(self.table) if self.bytes <= BROADCAST_BYTES else self.table
        lanes = [f"lane{i}" for i in range(LANES)]
        hit = reduce(lambda a, b: a & b, [F.expr(f"shiftright({lane}, {_bit(i, column)}) & 1") == 1 for i, lane in enumerate(lanes)])
        found = df.withColumn("block", _block(F.col(column), self.blocks)).join(side, "block", "left")
        return found.withColumn(flag, F.coalesce(hit, F.lit(False))).drop("block", *lanes)


def listed(pages: DataFrame, labels: Sequence[str] = LISTED_LABELS) -> DataFrame:
    """The production list: canonical URLs of pages on hosts with one of the labels."""
    pattern = r"(^|\.)(" + "|".join(labels) + r")\."
    return pages.where(host(F.col("url")).rlike(pattern)).select(canonical(F.col("url")).alias("canon")).distinct()


def filter_urls(pages: DataFrame, block_list: DataFrame, rules: Sequence[tuple[str, str, str]] = RULES) -> DataFrame:
    """page_id, host, path, rule, verdict, listed: the longest rule's verdict, else whether
    the list holds the canonical URL.  ``block_list`` has one column ``canon``."""
    url = F.col("url")
    block_list = block_list.select("canon").distinct()
    bloom = BlockedBloom(block_list, "canon")
    rows = pages.select("page_id", host(url).alias("host"), path(url).alias("path"), canonical(url).alias("canon"))
    rows = bloom.flagged(rows, "canon")
    exact = rows.where("possible").join(block_list.withColumn("listed", F.lit(True)), "canon", "left")
    rows = exact.unionByName(rows.where("not possible"), allowMissingColumns=True)
    rule = rule_of(rules, F.col("host"), F.col("path"))
    return rows.withColumn("r", rule).select(
        "page_id", "host", "path", F.col("r.rule").alias("rule"),
        F.coalesce("r.verdict", F.when(F.col("listed"), "block"), F.lit("allow")).alias("verdict"),
        F.coalesce("listed", F.lit(False)).alias("listed"),
    )
