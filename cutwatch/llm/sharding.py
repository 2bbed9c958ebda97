"""Balanced label propagation: linked documents share shards, and shards hold equally many rows.

Documents with equal texts are linked. Every document starts in a hashed shard; a block is what one group holds in
one shard. In each round every group looks at its neighbours' shards, that is the histogram of its blocks, and its
blocks want to move where most of it already is, among the shards with room (ties by hash). Quotas keep that from
overfilling a shard: what moves into a shard in a round, in order of gain, is at most the room that linked rows leave
in it. A threshold on the running sum over a bounded table (shards x gain classes x salts) picks the movers, so no
shard's or group's rows meet in one task. Documents without links move only at the end: every shard keeps its quota,
lonely rows leave first, and what is over fills the shards that lack rows, so counts differ by at most one.

All of it is DataFrame operations. Nulls: a null text is size 8, has no checksum and is linked to nothing; a null id
hashes as such. Repeated rows are linked by their equal texts and numbered apart. Empty tables give empty results.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from cutwatch.sources.scratch import Scratch

ROUNDS = 8
#: Rows that are numbered in one task at most, if hashes spread them evenly.
CELL_ROWS = 200_000


def _numbered(df: DataFrame, first: Column, salt: Column, order: list[str]) -> DataFrame:
    """``df`` with ``nth``, its rows' number within their shard, gapless from 0: rows are numbered within (shard,
    first, salt), and a running sum over the counts of those, a table of bounded size, gives each its start."""
    df = df.withColumn("_first", first).withColumn("_salt", salt)
    cells = df.groupBy("shard", "_first", "_salt").agg(F.count(F.lit(1)).alias("_n"))
    before = F.sum("_n").over(W.partitionBy("shard").orderBy("_first", "_salt")) - F.col("_n")
    starts = cells.select("shard", "_first", "_salt", before.alias("_start"))
    own = F.row_number().over(W.partitionBy("shard", "_first", "_salt").orderBy(*order)) - 1
    out = df.withColumn("_own", own).join(F.broadcast(starts), ["shard", "_first", "_salt"])
    return out.withColumn("nth", F.col("_start") + F.col("_own")).drop("_first", "_salt", "_start", "_own")


def _literal(values: list[int]) -> Column:
    return F.array(*(F.lit(v).cast("long") for v in values))


def _round(blocks: DataFrame, free: list[int], turn: int) -> DataFrame:
    """Blocks (g, home, shard, n, moved) after one round; ``free`` is the room that linked rows leave in each shard."""
    room = _literal(free)
    held = blocks.groupBy("g", "shard").agg(F.sum("n").alias("here"), F.max("n").alias("unit"))
    seen = F.collect_list(F.struct("here", F.xxhash64("g", "shard").alias("tie"), "shard"))  # at most one a shard
    wishes = held.groupBy("g").agg(seen.alias("seen"), F.max("unit").alias("unit")).filter(F.size("seen") > 1)
    best = F.array_max(F.filter("seen", lambda x: F.get(room, x["shard"]) >= F.col("unit")))
    wishes = wishes.withColumn("best", best).filter("best is not null").select("g", F.col("best.shard").alias("to"), F.col("best.here").alias("most"))
    moving = blocks.select("g", "home", "shard", "n").join(held.select("g", "shard", "here"), ["g", "shard"]).join(wishes, "g", "left")
    wants = (F.col("to") != F.col("shard")) & (F.col("here") <= F.col("most"))
    # gains in classes of powers of two: blocks that most of their group pulls move first
    gain = F.when(wants, -F.floor(F.log2(F.col("most").cast("double"))))
    moving = moving.withColumn("gain", gain.cast("int")).withColumn("cell", F.pmod(F.xxhash64("g", "home", F.lit(turn)), F.lit(1024)).cast("int"))
    cells = moving.filter("gain is not null").groupBy("to", "gain", "cell").agg(F.sum("n").alias("mass"))
    upto = F.sum("mass").over(W.partitionBy("to").orderBy("gain", "cell"))
    passed = cells.withColumn("upto", upto).filter(F.col("upto") <= F.get(room, F.col("to"))).select("to", "gain", "cell", F.lit(True).alias("moved"))
    done = moving.join(F.broadcast(passed), ["to", "gain", "cell"], "left")
    return done.select("g", "home", F.when(F.col("moved"), F.col("to")).otherwise(F.col("shard")).alias("shard"), "n", F.coalesce("moved", F.lit(False)).alias("moved"))


def _per_shard(df: DataFrame, shards: int, n: str | None = None) -> list[int]:
    """Rows (or the sum of ``n``) in each shard: as many numbers as shards."""
    count = F.sum(n) if n else F.count(F.lit(1))
    got = {r[0]: r[1] for r in df.groupBy("shard").agg(count).collect()}
    return [got.get(s, 0) for s in range(shards)]


def shard(docs: DataFrame, id: str = "doc_id", text: str = "text", shards: int = 24, rounds: int = ROUNDS) -> DataFrame:
    """(id, size, text_crc32, shard, slot, linked): size is the text's UTF-8 bytes plus 8, slot numbers a shard's rows
    gapless from 0, linked is the number of other documents with the same text."""
    scratch = Scratch(docs.sparkSession, "shards")
    raw = F.col(text).cast("binary")
    alone = F.concat(F.lit("null "), F.hex(F.xxhash64(id, F.lit(5))))
    rows = docs.select(
        F.col(id).alias("_id"),
        (F.coalesce(F.octet_length(text), F.lit(0)) + 8).cast("long").alias("size"),
        F.crc32(raw).alias("text_crc32"),
        F.coalesce(F.sha2(raw, 256).substr(1, 32), alone).alias("g"),
        F.col(text).isNotNull().alias("_text"),
        F.pmod(F.xxhash64(id, text, F.lit(11)), F.lit(shards)).cast("int").alias("home"),
        F.xxhash64(id, text).alias("h"),
    )
    rows = scratch.save(rows, "rows")
    total = rows.count()
    quota = [total // shards + (s < total % shards) for s in range(shards)]

    blocks = rows.filter("_text").groupBy("g", "home").agg(F.count(F.lit(1)).alias("n"))
    groups = scratch.save(blocks.groupBy("g").agg(F.sum("n").alias("n_group")).filter("n_group > 1"), "groups")
    blocks = blocks.join(groups, "g", "left_semi").select("g", "home", F.col("home").alias("shard"), "n")
    blocks = scratch.save(blocks, "blocks-0")
    for turn in range(rounds):
        free = [q - n for q, n in zip(quota, _per_shard(blocks, shards, "n"), strict=True)]
        blocks = scratch.save(_round(blocks, free, turn), f"blocks-{turn + 1}")
        if blocks.filter("moved").isEmpty():
            break

    here = blocks.groupBy("g", "shard").agg(F.sum("n").alias("here"))
    placed = blocks.select("g", "home", "shard").join(here, ["g", "shard"]).join(groups, "g").withColumnRenamed("shard", "_to")
    at = rows.join(placed, ["g", "home"], "left")
    at = at.select("_id", "size", "text_crc32", "g", "h", F.coalesce("_to", "home").alias("shard"), F.coalesce(F.col("n_group") - 1, F.lit(0)).alias("linked"), F.coalesce("here", F.lit(1)).alias("here"))
    # the most linked rows of a shard get the first numbers; what a group holds stays together unless it is much
    salts = max(64, -(-total // (shards * CELL_ROWS)))
    salt = F.pmod(F.when(F.col("here") > 256, F.col("h")).otherwise(F.xxhash64("g")), F.lit(salts)).cast("int")
    at = scratch.save(_numbered(at, -F.floor(F.log2(F.col("here").cast("double"))), salt, ["g", "h", "_id"]), "placed")

    # rows over a shard's quota take the free slots of others: both are numbered through, and meet by number
    count = _per_shard(at, shards)
    extra = [max(0, n - q) for n, q in zip(count, quota, strict=True)]
    gap = [max(0, q - n) for n, q in zip(count, quota, strict=True)]
    upto = lambda xs: [sum(xs[:s]) for s in range(len(xs))]
    own_quota = F.get(_literal(quota), F.col("shard"))
    k = F.get(_literal(upto(extra)), F.col("shard")) + F.col("nth") - own_quota
    takers = [s for s in range(shards) if gap[s]] or [0]
    starts = [upto(gap)[s] for s in takers]
    taker = F.size(F.filter(_literal(starts), lambda start: start <= F.col("_k"))) - 1
    at = at.withColumn("_over", F.col("nth") >= own_quota).withColumn("_k", k).withColumn("_taker", taker)
    moved = F.get(_literal([count[s] for s in takers]), F.col("_taker")) + F.col("_k") - F.get(_literal(starts), F.col("_taker"))
    return at.select(
        F.col("_id").alias(id),
        "size",
        "text_crc32",
        F.when(F.col("_over"), F.get(_literal(takers), F.col("_taker"))).otherwise(F.col("shard")).cast("int").alias("shard"),
        F.when(F.col("_over"), moved).otherwise(F.col("nth")).cast("long").alias("slot"),
        "linked",
    )
