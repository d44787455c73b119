"""Extendible hashing: rows dealt to shards by a prefix of their key's hash, native expressions only.

The directory maps hash prefixes to shards.  It starts as one shard; a shard over the byte limit splits on the next
hash bit, and only such shards split, so every shard has its own local depth.  Here the splits aren't replayed one by
one: bytes are summed once for fine hash cells, sums of all coarser prefixes follow from the cells, and a shard is the
shortest prefix whose sum fits.  Only (id, hash, bytes) moves, never the text.

Defined results: a null text has 0 bytes, a null id hashes like the empty string, repeated rows hash alike and stay
together as long as their shard fits.  Rows of one single hash that don't fit together overflow into numbered parts.
A row over the limit by itself can't be split: it gets a part of its own.  An empty table gives no shards.  Other columns
are ignored.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from nearorder.llm.common import Query, durable, table

HASH_BITS = 60
#: Cells are finer than the expected shards by so many bits.
CELL_BITS = 4
REFINE_BITS = 8
LIMIT = 128 << 20
#: The limit of the registered query, low enough that even the smallest table splits.
QUERY_LIMIT = 1 << 20


def key_hash(key: Column) -> Column:
    """The first 60 bits of the key's MD5: evenly spread, and any SQL engine has it."""
    return F.conv(F.substring(F.md5(F.coalesce(key.cast("string"), F.lit(""))), 1, HASH_BITS // 4), 16, 10).cast("long")


def prefix(depth: Column | int, h: Column | None = None) -> Column:
    h = F.col("h") if h is None else h
    depth = F.lit(depth) if isinstance(depth, int) else depth
    return F.call_function("shiftright", h, F.lit(HASH_BITS) - depth)


def _cells(rows: DataFrame, depth: int) -> DataFrame:
    return rows.groupBy(prefix(depth).alias("cell")).agg(F.sum("n_bytes").alias("bytes"), F.count("*").alias("n"), F.min("h").alias("lo"), F.max("h").alias("hi")).withColumn("cell_depth", F.lit(depth))


def directory(rows: DataFrame, limit: int) -> tuple[DataFrame, list[int]]:
    """(shards, depths of the cells): one row (depth, prefix, bytes, n, cell, cell_depth) for each cell of each shard.

    ``rows`` has h and n_bytes.  Cells that are still over the limit are refined, and only those, as long as their
    hashes differ.
    """
    whole = rows.agg(F.sum("n_bytes")).first()[0] or 0
    depth = min(HASH_BITS, max(0, math.ceil(math.log2(max(1, whole / limit)))) + CELL_BITS)
    part, parts, depths = rows, [], []
    while True:
        cells, depths = durable(_cells(part, depth)), [*depths, depth]
        hot = (F.col("bytes") > limit) & (F.col("lo") < F.col("hi"))
        parts.append(cells.filter(~hot))
        if depth == HASH_BITS or cells.filter(hot).isEmpty():
            break
        part = part.join(cells.filter(hot).select("cell"), prefix(depth) == F.col("cell"), "left_semi")
        depth = min(HASH_BITS, depth + REFINE_BITS)
    cells = parts[0]
    for more in parts[1:]:
        cells = cells.unionByName(more)
    chains = cells.select("*", F.explode(F.sequence(F.lit(0), F.col("cell_depth"))).alias("depth")).withColumn("prefix", F.call_function("shiftright", F.col("cell"), F.col("cell_depth") - F.col("depth")))
    sums = durable(chains.groupBy("depth", "prefix").agg(F.sum("bytes").alias("shard_bytes"), F.max((F.col("depth") == F.col("cell_depth")).cast("int")).alias("last")))
    # a shard fits, or can't split, and its parent is over the limit; a parent has two children at most
    parents = sums.filter(F.col("shard_bytes") > limit).select((F.col("depth") + 1).alias("depth"), F.col("prefix").alias("up"))
    shards = sums.withColumn("up", F.call_function("shiftright", F.col("prefix"), F.lit(1))).join(parents.withColumn("over", F.lit(True)), ["depth", "up"], "left")
    shards = shards.filter((F.col("over") | (F.col("depth") == 0)) & ((F.col("shard_bytes") <= limit) | (F.col("last") == 1)))
    # the cells below a shard, at the first cell depth from its own on
    first = F.lit(depths[-1])
    for d in reversed(depths[:-1]):
        first = F.when(F.col("depth") <= d, F.lit(d)).otherwise(first)
    shards = shards.withColumn("cell_depth", first).withColumn("below", F.call_function("shiftleft", F.lit(1).cast("long"), F.col("cell_depth") - F.col("depth")))
    low = F.call_function("shiftleft", F.col("prefix"), F.col("cell_depth") - F.col("depth"))
    return shards.select("cell_depth", F.explode(F.sequence(low, low + F.col("below") - 1)).alias("cell"), "depth", "prefix", "shard_bytes"), depths


def extendible_shards(df: DataFrame, limit: int = LIMIT, key: str = "doc_id", text: str = "text") -> DataFrame:
    """``key``, n_bytes, depth and shard ('depth:prefix', or 'depth:prefix.part' on overflow) of every row."""
    size = F.coalesce(F.octet_length(text), F.lit(0)).cast("long")
    rows = durable(df.select(F.col(key).alias("id"), size.alias("n_bytes"), key_hash(F.col(key)).alias("h")))
    shards, depths = directory(rows, limit)
    shards = durable(shards)
    # the finest cell of a row that the directory has
    dealt = rows.withColumn("at", F.explode(F.array(*(F.struct(F.lit(d).alias("cell_depth"), prefix(d).alias("cell")) for d in depths)))) if len(depths) > 1 else rows.withColumn("at", F.struct(F.lit(depths[0]).alias("cell_depth"), prefix(depths[0]).alias("cell")))
    dealt = dealt.select("id", "n_bytes", "h", "at.*").join(shards, ["cell_depth", "cell"])
    name = F.concat_ws(":", F.col("depth").cast("string"), F.col("prefix").cast("string"))
    if shards.filter(F.col("shard_bytes") > limit).isEmpty():
        return dealt.select(F.col("id").alias(key), "n_bytes", "depth", name.alias("shard"))
    fine = dealt.filter(F.col("shard_bytes") <= limit).withColumn("part", F.lit(None).cast("long"))
    fine = fine.select("id", "n_bytes", "depth", name.alias("name"), "part")
    over = _overflow(dealt.filter(F.col("shard_bytes") > limit).select("id", "n_bytes", "depth", name.alias("name")), limit)
    out = fine.unionByName(over)
    return out.select(F.col("id").alias(key), "n_bytes", "depth", F.concat_ws(".", "name", F.col("part").cast("string")).alias("shard"))


def _overflow(rows: DataFrame, limit: int) -> DataFrame:
    """Numbered parts of shards whose rows share one hash: prefix sums in two steps, never a whole shard in one task."""
    rows = durable(rows.repartition(F.spark_partition_id(), F.monotonically_increasing_id() % 64)).withColumn("p", F.spark_partition_id()).withColumn("i", F.monotonically_increasing_id())
    rows = durable(rows).withColumn("fat", (F.col("n_bytes") > limit).cast("int"))
    most = rows.filter("fat = 0").agg(F.max("n_bytes")).first()[0] or 0
    step = max(1, limit - most)
    sums = rows.groupBy("name", "fat", "p").agg(F.sum("n_bytes").alias("b"), F.count("*").alias("c"))
    before = Window.partitionBy("name", "fat").orderBy("p").rowsBetween(Window.unboundedPreceding, -1)
    sums = sums.select("name", "fat", "p", F.coalesce(F.sum("b").over(before), F.lit(0)).alias("b0"), F.coalesce(F.sum("c").over(before), F.lit(0)).alias("c0"))
    local = Window.partitionBy("name", "fat", "p").orderBy("i").rowsBetween(Window.unboundedPreceding, -1)
    rows = rows.withColumn("b1", F.coalesce(F.sum("n_bytes").over(local), F.lit(0))).withColumn("c1", F.coalesce(F.count("*").over(local), F.lit(0)))
    part = F.when(F.col("fat") == 1, -1 - (F.col("c0") + F.col("c1"))).otherwise(F.floor((F.col("b0") + F.col("b1")) / step))
    return rows.join(sums, ["name", "fat", "p"]).select("id", "n_bytes", "depth", "name", part.cast("long").alias("part"))


def op7_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return extendible_shards(table(spark, sf_dir, "documents", "doc_id", "text"), QUERY_LIMIT)


QUERIES: dict[str, Query] = {"op7_sharding": op7_sharding}
ORACLES = {
    "op7_sharding": f"""
WITH r AS (SELECT doc_id, coalesce(strlen(text), 0)::BIGINT AS n_bytes,
                  ('0x' || substr(md5(coalesce(doc_id::VARCHAR, '')), 1, 15))::BIGINT AS h FROM documents),
d AS (SELECT unnest(range(0, 40))::INT AS depth),
b AS (SELECT depth, h >> (60 - depth) AS prefix, sum(n_bytes) AS bytes FROM r, d GROUP BY 1, 2),
s AS (SELECT r.doc_id, r.n_bytes, r.h, min(b.depth) AS depth FROM r, b
      WHERE b.prefix = r.h >> (60 - b.depth) AND b.bytes <= {QUERY_LIMIT} GROUP BY ALL)
SELECT doc_id, n_bytes, depth, depth || ':' || (h >> (60 - depth)) AS shard FROM s
"""
}
