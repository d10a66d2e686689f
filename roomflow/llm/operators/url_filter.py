"""URL filter: rules first, then a blocked Bloom filter whose hits an exact hash join confirms."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..common import ascii_lower, at_hand, staged

WORDS = 8  # of 64 bits: a block is one 64-byte cache line, and a key sets one bit in each word
BITS_PER_KEY = 16


@dataclass(frozen=True)
class Rule:
    verdict: str
    host: str
    path: str

    @property
    def text(self) -> str:
        return self.host + self.path


def host_of(url: Column) -> Column:
    """What follows the first `://`, up to `/`, `?`, `#` or the end, A-Z lower-cased; else empty."""
    return ascii_lower(F.coalesce(F.regexp_extract(url, r"(?s)^.*?://([^/?#]*)", 1), F.lit("")))


def path_of(url: Column) -> Column:
    """What follows the host, up to `?`, `#` or the end; else empty."""
    return F.coalesce(F.regexp_extract(url, r"(?s)^.*?://[^/?#]*([^?#]*)", 1), F.lit(""))


def canonical(host: Column, path: Column) -> Column:
    """Host and path without scheme, query, fragment and closing slashes."""
    return F.regexp_replace(F.concat(host, path), r"/+\z", "")


def longest_rule(rules: list[Rule], host: Column, path: Column) -> tuple[Column, Column]:
    """Text and verdict of the longest fitting rule, null where none fits; of equal lengths the
    one listed first wins. The rules are a short parameter list, folded into one expression."""
    text, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for r in reversed(sorted(rules, key=lambda r: -len(r.text))):
        fits = ((host == r.host) | host.endswith("." + r.host)) & path.startswith(r.path)
        text = F.when(fits, F.lit(r.text)).otherwise(text)
        verdict = F.when(fits, F.lit(r.verdict)).otherwise(verdict)
    return text, verdict


def _addressed(df: DataFrame, key: str, n_blocks: int) -> DataFrame:
    """Adds the key's block number and its mask words m0..m7."""
    return df.withColumns({"_block": F.pmod(F.xxhash64(key), F.lit(n_blocks)), "_g": F.xxhash64(key, F.lit(1))}).withColumns(
        {f"m{i}": F.expr(f"shiftleft(1L, cast(shiftrightunsigned(_g, {6 * i}) & 63 as int))") for i in range(WORDS)}
    ).drop("_g")


def build_blocks(listed: DataFrame, key: str, n_blocks: int) -> DataFrame:
    """One row of eight words per non-empty block; bit_or combines on the map side."""
    return _addressed(listed, key, n_blocks).groupBy("_block").agg(*(F.bit_or(f"m{i}").alias(f"w{i}") for i in range(WORDS)))


def listed_in(urls: DataFrame, key: str, listed: DataFrame, broadcast_bytes: int = 32 << 20) -> DataFrame:
    """Distinct values of `key` in `urls` that occur in `listed.key`.

    A blocked Bloom filter with 16 bits for each listed key passes possible hits, and an exact
    hash join removes its false positives. The filter's size is known before it is used: up to
    `broadcast_bytes` every executor gets a copy; beyond, blocks and keys meet by block number
    in a shuffled join, so nothing sent to all executors grows with the list.
    """
    listed = staged(listed.select(key).where(F.col(key).isNotNull()).distinct(), "listed")
    n_blocks = max(1, -(-listed.count() * BITS_PER_KEY // (64 * WORDS)))
    blocks = build_blocks(listed, key, n_blocks)
    if n_blocks * 8 * (WORDS + 1) <= broadcast_bytes:
        blocks = F.broadcast(blocks)
    asked = _addressed(urls.select(key).where(F.col(key).isNotNull()).distinct(), key, n_blocks)
    passes = F.lit(True)
    for i in range(WORDS):
        passes = passes & (F.col(f"w{i}").bitwiseAND(F.col(f"m{i}")) == F.col(f"m{i}"))
    possible = asked.join(blocks, "_block").where(passes).select(key)
    return possible.join(listed.hint("shuffle_hash"), key, "left_semi")


def filter_urls(pages: DataFrame, rules: list[Rule], listed: DataFrame, url: str = "url", broadcast_bytes: int = 32 << 20) -> DataFrame:
    """`pages` with host, path, canonical_url, rule and verdict.

    The longest fitting rule decides; where none fits, a page is blocked when its canonical URL
    is in `listed` (a column `canonical_url`) and allowed otherwise. A null url, or one without
    `://`, has empty host and path: no rule fits and it is allowed. Repeated rows each get their
    verdict; an empty table gives an empty result; columns of those five names are replaced.

    The hits, one row a listed URL that occurs, are staged and measured: up to `broadcast_bytes`
    every executor gets them and pages are not shuffled at all, so a URL that a third of them share
    burdens no task; beyond, both sides are plain shuffles whose hot keys the planner splits.
    """
    added = ["host", "path", "canonical_url", "rule", "verdict"]
    out = pages.select(F.col(url).alias("_url"), *[c for c in pages.columns if c not in added and c != "_url"])
    out = out.withColumns({"host": host_of(F.col("_url")), "path": path_of(F.col("_url"))})
    text, by_rule = longest_rule(rules, F.col("host"), F.col("path"))
    out = out.withColumns({"canonical_url": canonical(F.col("host"), F.col("path")), "rule": text, "_by_rule": by_rule})
    open_ = out.where(F.col("_by_rule").isNull() & (F.col("canonical_url") != ""))
    hits = staged(listed_in(open_, "canonical_url", listed, broadcast_bytes).withColumn("_hit", F.lit(True)), "hits")
    # rows that a rule decides carry a null key: they match nothing and crowd no join key
    key = F.when(F.col("_by_rule").isNull(), F.col("canonical_url"))
    hits = at_hand(hits.withColumnRenamed("canonical_url", "_key"), broadcast_bytes)
    out = out.withColumn("_key", key).join(hits, "_key", "left")
    verdict = F.coalesce(F.col("_by_rule"), F.when(F.col("_hit"), "block").otherwise("allow"))
    return out.withColumn("verdict", verdict).drop("_url", "_by_rule", "_hit", "_key")
