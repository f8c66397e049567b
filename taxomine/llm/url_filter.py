"""URL filter: allow and block rules first, then a list of canonical URLs behind a blocked Bloom filter.

Edge cases: a null url or one without ``://`` has empty host and path, fits no rule, is on no list
and is allowed. Repeated rows are judged one by one; a very long url is one row like others; of rules of equal length that fit,
the longer host wins, then the later one of the list; an empty table gives an empty result, an empty list blocks nothing.
Extra columns are ignored or carried by the caller. A listed URL stands for all of its queries and fragments.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from taxomine.session import cut

UPPER, LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
LANES = 8
LANE_BITS = 64
#: 2^18 blocks of 64 bytes: the broadcast filter never passes 16 MB of bits. A longer list only
#: makes more possible hits, which the exact join removes.
MAX_BLOCKS = 1 << 18


def host_and_path(url: Column) -> tuple[Column, Column]:
    """Host (A-Z lower-cased) and path; both empty for null or without ``://``."""
    at = F.instr(url, "://")
    rest = F.when(at > 0, F.substring(url, at + 3, F.length(url))).otherwise(F.lit(""))
    rest = F.coalesce(rest, F.lit(""))
    host = F.translate(F.regexp_extract(rest, r"^([^/?#]*)", 1), UPPER, LOWER)
    return host, F.regexp_extract(rest, r"^[^/?#]*([^?#]*)", 1)


def canonical_key(host: Column, path: Column) -> Column:
    """The key under which a URL is listed: host without ``www.`` or ``m.``, path without end slashes.

    Scheme, query and fragment do not count. Null where the host is empty.
    """
    bare = F.regexp_replace(host, r"^(www\.|m\.)", "")
    return F.when(host != "", F.concat(bare, F.regexp_replace(path, r"/+$", "")))


def _fits(host: Column, path: Column, rule: dict) -> Column:
    at = (host == rule["host"]) | host.endswith("." + rule["host"])
    return at & path.startswith(rule["path"])


def longest_rule(host: Column, path: Column, rules: list[dict]) -> tuple[Column, Column]:
    """Name and verdict of the longest rule that fits, as one CASE chain (for up to some dozens of rules)."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for r in sorted(rules, key=lambda r: (len(r["host"]) + len(r["path"]), len(r["host"]))):
        name = F.when(_fits(host, path, r), F.lit(r["host"] + r["path"])).otherwise(name)
        verdict = F.when(_fits(host, path, r), F.lit(r["verdict"])).otherwise(verdict)
    return name, verdict


def _block_and_bits(key: Column, n_blocks: int) -> tuple[Column, list[Column]]:
    block = F.pmod(F.xxhash64(key), F.lit(n_blocks))
    second = F.xxhash64(key, F.lit(1))
    shifts = [F.shiftrightunsigned(second, 6 * i).bitwiseAND(F.lit(LANE_BITS - 1)).cast("int") for i in range(LANES)]
    return block, [F.call_function("shiftleft", F.lit(1).cast("long"), x) for x in shifts]


def blocked_bloom(listed: DataFrame, key: str, bits_per_key: int = 16, max_blocks: int = MAX_BLOCKS) -> tuple[DataFrame, int]:
    """(filter rows, number of blocks): one row per used block with eight 64-bit lanes.

    Each key sets one bit in each lane of one block, so a test reads a single block.
    """
    wanted = -(-max(1, listed.count()) * bits_per_key // (LANES * LANE_BITS))
    n_blocks = int(min(max_blocks, max(1, wanted)))
    block, lanes = _block_and_bits(F.col(key), n_blocks)
    rows = listed.where(F.col(key).isNotNull()).select(block.alias("block"), *[x.alias(f"lane{i}") for i, x in enumerate(lanes)])
    return rows.groupBy("block").agg(*[F.bit_or(f"lane{i}").alias(f"word{i}") for i in range(LANES)]), n_blocks


def possible_hits(rows: DataFrame, key: str, bloom: DataFrame, n_blocks: int) -> DataFrame:
    """rows with a boolean ``maybe``. The filter is broadcast: its size is bounded by max_blocks."""
    block, lanes = _block_and_bits(F.col(key), n_blocks)
    out = rows.withColumn("_block", block).join(F.broadcast(bloom.withColumnRenamed("block", "_block")), "_block", "left")
    hit = F.col(key).isNotNull()
    for i, lane in enumerate(lanes):
        hit = hit & (F.coalesce(F.col(f"word{i}"), F.lit(0)).bitwiseAND(lane) != 0)
    return out.withColumn("maybe", hit).drop("_block", *[f"word{i}" for i in range(LANES)])


def on_list(rows: DataFrame, listed: DataFrame, key: str, salts: int = 8) -> DataFrame:
    """rows with a boolean ``listed``: Bloom filter first, exact salted hash join for possible hits only."""
    # Written once: the filter's size, the filter and the join all read the short list, not its source.
    keys = cut(listed.select(F.col(key)).where(F.col(key).isNotNull()).distinct(), "url-list")
    bloom, n_blocks = blocked_bloom(keys, key)
    tested = possible_hits(rows, key, bloom, n_blocks)
    spread = keys.select(key, F.explode(F.sequence(F.lit(0), F.lit(salts - 1))).alias("_salt"), F.lit(True).alias("_on"))
    # The salt takes the row's position in its task, so one hot URL is dealt over all salts.
    hits = tested.where("maybe").withColumn("_salt", F.pmod(F.monotonically_increasing_id(), F.lit(salts)).cast("int"))
    hits = hits.join(spread, [key, "_salt"], "left")
    sure = hits.withColumn("listed", F.coalesce("_on", F.lit(False))).drop("_on", "_salt")
    return sure.unionByName(tested.where(~F.col("maybe")).withColumn("listed", F.lit(False)))


def judge(pages: DataFrame, listed: DataFrame, rules: list[dict]) -> DataFrame:
    """page_id, host, path, rule, verdict, listed for every row of pages(page_id, url).

    listed(url): blocked URLs. A rule decides where one fits; else a listed URL is blocked, others allowed.
    """
    host, path = host_and_path(F.col("url"))
    rows = pages.select("page_id", host.alias("host"), path.alias("path"))
    rows = rows.withColumn("_key", canonical_key(F.col("host"), F.col("path")))
    black = listed.select(canonical_key(*host_and_path(F.col("url"))).alias("_key"))
    name, verdict = longest_rule(F.col("host"), F.col("path"), rules)
    found = on_list(rows, black, "_key").withColumn("rule", name)
    return found.select("page_id", "host", "path", "rule", F.coalesce(verdict, F.when(F.col("listed"), "block").otherwise("allow")).alias("verdict"), "listed")
