"""Sharding by extendible hashing, in DataFrame functions only.

A directory is indexed by leading bits of a hash. A bucket that holds more than the byte limit, and only such a
bucket, splits on its next bit, until each fits. The bits come from the key's hash (rows of a key stay together
while they fit a shard) and go on with those of the row itself, so a key of any size is split too.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import kept, ready

KEY_BITS, ROW_BITS = 60, 60
#: Bits that one round adds for buckets that still don't fit.
ROUND_BITS = 8


def md5_bits(value: Column) -> Column:
    """The first 60 bits of the MD5 of a string, as a long."""
    return F.conv(F.substring(F.md5(value.cast("binary")), 1, 15), 16, 10).cast("long")


def split_cells(cells: DataFrame, bits: int, limit: int) -> DataFrame:
    """Leaf buckets of one round: root, cell, size, rows -> root, depth (bits used), prefix, size, rows, fits, one leaf a row.

    `cells` has the bytes and rows of each `bits`-bit cell under each root; a root is a bucket that doesn't fit.
    """
    up = cells.withColumn("depth", F.explode(F.sequence(F.lit(1), F.lit(bits))))
    up = up.withColumn("prefix", F.expr(f"shiftright(cell, {bits} - depth)"))
    nodes = up.groupBy("root", "depth", "prefix").agg(F.sum("size").alias("size"), F.sum("rows").alias("rows"))
    # siblings meet under their parent: its size is their sum, so no join is needed
    kids = nodes.groupBy("root", "depth", F.expr("shiftright(prefix, 1)").alias("parent")).agg(F.sum("size").alias("p_size"), F.sum("rows").alias("p_rows"), F.collect_list(F.struct("prefix", "size", "rows")).alias("kids"))
    split = kids.filter((F.col("p_size") > limit) & (F.col("p_rows") > 1)).select("root", "depth", F.explode("kids").alias("k")).select("root", "depth", "k.*")
    fits = (F.col("size") <= limit) | (F.col("rows") == 1)
    return split.withColumn("fits", fits).filter(fits | (F.col("depth") == bits))


def assign(docs: DataFrame, limit: int, key: str = "doc_id") -> DataFrame:
    """The shard of every row: the key, n_bytes, depth (bits of its bucket), shard (those bits as text), shard_bytes, shard_rows.

    Every shard holds at most `limit` bytes of text (UTF-8), but for a single row that is larger. A null text has
    0 bytes; a null key hashes as the empty text; repeated rows are dealt by their row number once their key's
    bits are used up. An empty table gives no rows; one shard with depth 0 and the empty prefix holds all rows
    where they fit. Other columns are ignored.
    """
    ready(docs.sparkSession)
    named = F.coalesce(F.col(key).cast("string"), F.lit(""))
    rows = docs.select(F.col(key), F.coalesce(F.octet_length("text"), F.lit(0)).cast("long").alias("n_bytes"), md5_bits(named).alias("kh"))
    rows = kept(rows.withColumn("rh", F.monotonically_increasing_id()))
    rows = rows.withColumn("rh", md5_bits(F.concat_ws("/", named, F.col("rh"))))
    total, n = rows.agg(F.sum("n_bytes"), F.count("*")).first()
    total = total or 0
    if total <= limit or n <= 1:
        return rows.select(key, "n_bytes", F.lit(0).alias("depth"), F.lit("").alias("shard"), F.lit(total).cast("long").alias("shard_bytes"), F.lit(n).cast("long").alias("shard_rows"))
    bits = lambda start, n: (F.expr(f"shiftright(kh, {KEY_BITS - start - n})") if start + n <= KEY_BITS else F.expr(f"shiftright(rh, {KEY_BITS + ROW_BITS - start - n})")).bitwiseAND((1 << n) - 1)
    todo, done, start = rows.withColumn("root", F.lit("")), [], 0
    step = min(24, max(ROUND_BITS, math.ceil(math.log2(total / limit)) + 4))
    while True:
        edge = KEY_BITS if start < KEY_BITS else KEY_BITS + ROW_BITS
        step = min(step, edge - start)
        here = todo.withColumn("cell", bits(start, step))
        leaves = split_cells(here.groupBy("root", "cell").agg(F.sum("n_bytes").alias("size"), F.count("*").alias("rows")), step, limit)
        # a leaf of depth d stands for a run of 2^(step - d) cells
        spread = leaves.withColumn("cell", F.explode(F.expr(f"sequence(shiftleft(prefix, {step} - depth), shiftleft(prefix + 1, {step} - depth) - 1)")))
        shard = F.concat("root", F.lpad(F.bin("prefix"), F.col("depth"), "0"))
        spread = spread.select("root", "cell", shard.alias("shard"), "fits", "size", "rows")
        found = here.join(spread, ["root", "cell"])
        last = start + step >= KEY_BITS + ROW_BITS
        fitting = found if last else found.filter("fits")
        done.append(fitting.select(key, "n_bytes", F.length("shard").alias("depth"), "shard", F.col("size").alias("shard_bytes"), F.col("rows").alias("shard_rows")))
        start += step
        if last:
            break
        rest = found.filter(~F.col("fits"))
        if rest.isEmpty():
            break
        todo = kept(rest.select(key, "n_bytes", "kh", "rh", F.col("shard").alias("root")))
        step = ROUND_BITS
        if start < KEY_BITS and todo.groupBy("root").agg((F.min("kh") != F.max("kh")).alias("many")).filter("many").isEmpty():
            todo = kept(todo.withColumn("root", F.concat("root", F.substring(F.lpad(F.bin("kh"), KEY_BITS, "0"), start + 1, KEY_BITS))))
            start = KEY_BITS  # one key a bucket: its own bits can't part it
    out = done[0]
    for more in done[1:]:
        out = out.unionByName(more)
    return out


def directory(assigned: DataFrame) -> DataFrame:
    """One row per shard: shard, depth, shard_bytes, shard_rows."""
    return assigned.groupBy("shard", "depth").agg(F.max("shard_bytes").alias("shard_bytes"), F.max("shard_rows").alias("shard_rows"))


def oracle(limit: int, table: str = "documents", deepest: int = 40) -> str:
    """SQL for `assign` where keys are unique and `deepest` bits part them."""
    return f"""WITH src AS (SELECT doc_id, CAST(coalesce(octet_length(encode(text)), 0) AS BIGINT) AS n_bytes, ('0x' || substr(md5(coalesce(CAST(doc_id AS VARCHAR), '')), 1, 15))::BIGINT AS kh FROM {table}),
    nodes AS (SELECT d, kh >> ({KEY_BITS} - d) AS prefix, sum(n_bytes) AS size, count(*) AS n FROM src, (SELECT unnest(range(0, {deepest} + 1)) AS d) GROUP BY ALL),
    depth_of AS (SELECT src.doc_id, src.n_bytes, src.kh, min(d) AS depth FROM src JOIN nodes ON nodes.prefix = src.kh >> ({KEY_BITS} - d) WHERE size <= {limit} OR n = 1 GROUP BY ALL)
    SELECT doc_id, n_bytes, CAST(depth AS INTEGER) AS depth, CASE WHEN depth = 0 THEN '' ELSE right(lpad(bin(kh), {KEY_BITS}, '0')[1:depth], depth::INTEGER) END AS shard, CAST(size AS BIGINT) AS shard_bytes, CAST(n AS BIGINT) AS shard_rows
    FROM depth_of JOIN nodes ON nodes.d = depth AND nodes.prefix = kh >> ({KEY_BITS} - depth)"""
