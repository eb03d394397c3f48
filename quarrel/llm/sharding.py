"""Sharding by balanced label propagation.

Every document starts in a shard that a hash names. In each round the members of a link group look at the shards that hold
the group, ask to move to the one that holds most of it, and are let in as far as that shard's quota goes; what is left
outside a full shard looks for another one in the next round. Documents without links have no wish of their own: they keep
their shard while its quota lasts and otherwise fill what is left. Counts of all shards end at most one apart (law `rows`).

A group is never brought together: rounds work on its counts by shard, and who moves is told by ranks that are counted in
salted buckets. What the driver holds is one number for each pair of shards.

Defined results: null texts are a group of their own (size 8, crc32 of nothing); repeated rows of a doc_id are rows of
their own; with fewer documents than shards some shards are empty; ties go to the smaller shard; no documents, no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from .common import cut, partitions, ranked, stored, table

SHARDS = 24
ROUNDS = 12


def _spread(rank: Column, ends: list[int], value: list[int]) -> Column:
    """value[i] for ranks in [ends[i - 1], ends[i])."""
    out = F.lit(None).cast("int")
    for end, v in sorted(zip(ends, value, strict=True), reverse=True):
        out = F.when(rank < end, F.lit(v)).otherwise(out)
    return out


def cut_edges(placed: DataFrame, group: str = "_group", shard: str = "shard") -> int:
    """Members outside the shard that holds most of their group: the links a star of each group would have across shards."""
    sizes = placed.groupBy(group, shard).agg(F.count(F.lit(1)).alias("n")).groupBy(group).agg((F.sum("n") - F.max("n")).alias("cut"))
    return int(sizes.agg(F.coalesce(F.sum("cut"), F.lit(0))).first()[0])


def propagate(nodes: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS) -> DataFrame:
    """(_row, shard) for nodes (_row long unique, _group): counts at most one apart, groups together as far as quotas go."""
    spark = nodes.sparkSession
    salts = max(4, partitions(spark))
    n = nodes.count()
    quota = [n // shards + (s < n % shards) for s in range(shards)]
    start = nodes.select("_row", "_group", F.pmod(F.xxhash64("_row"), F.lit(shards)).cast("int").alias("shard"))
    sizes = nodes.groupBy("_group").agg(F.count(F.lit(1)).alias("_n"))
    all_ = cut(start.join(sizes, "_group"))
    linked, single = all_.where("_n > 1"), all_.where("_n = 1").select("_row", "shard")
    room = list(quota)
    most = max(1, n // (shards * salts))
    settled, moving = [], linked.select("_row", "_group", "_n", "shard")
    for _ in range(rounds):
        if moving.isEmpty():
            break
        here = moving.groupBy("_group", "shard").agg(F.count(F.lit(1)).alias("_here"))
        free = F.element_at(F.array(*[F.lit(r) for r in room]), F.col("shard") + 1)
        # the label of a group: the shard with room that holds most of it; where none of its shards has room, the emptiest
        best = here.where(free > 0).groupBy("_group").agg(F.max(F.struct("_here", (-F.col("shard")).alias("s"))).alias("b")).select("_group", (-F.col("b.s")).alias("_to"))
        spare = max(range(shards), key=lambda s: (room[s], -s))
        want = moving.join(best, "_group", "left").withColumn("_to", F.coalesce("_to", F.lit(spare)))
        # a large group is ranked in several buckets
        want = want.withColumn("_part", F.xxhash64("_group", F.when(F.col("_n") > most, F.pmod(F.xxhash64("_row"), F.lit(4 * salts)))))
        # who is there already comes first, then whole groups in the order of their names
        lined = ranked(want, ["_to"], [F.col("shard") != F.col("_to"), "_group", "_row"], "_rank", ["_part"], salts)
        let = F.col("_rank") < F.element_at(F.array(*[F.lit(r) for r in room]), F.col("_to") + 1)
        told = stored(lined.withColumn("_in", let).select("_row", "_group", "_n", "shard", "_to", "_in"))
        took = {r._to: r.n for r in told.where("_in").groupBy("_to").agg(F.count(F.lit(1)).alias("n")).collect()}
        settled.append(told.where("_in").select("_row", F.col("_to").alias("shard")))
        moving = told.where("not _in").select("_row", "_group", "_n", "shard")
        room = [r - took.get(s, 0) for s, r in enumerate(room)]
    # the rest has no room near its group; it and the documents without links keep their shard or fill up
    loose = single.unionByName(moving.select("_row", "shard"))
    ordered = cut(ranked(loose, ["shard"], ["_row"], "_rank", ["_row"], salts))
    free = F.element_at(F.array(*[F.lit(r) for r in room]), F.col("shard") + 1)
    stay = ordered.where(F.col("_rank") < free)
    there = {r.shard: r.n for r in stay.groupBy("shard").agg(F.count(F.lit(1)).alias("n")).collect()}
    gaps, ends, at = [], [], 0
    for s in range(shards):
        if (gap := room[s] - there.get(s, 0)) > 0:
            at += gap
            gaps.append(s)
            ends.append(at)
    pool = ranked(ordered.where(F.col("_rank") >= free).select("_row", F.lit(0).alias("_all")), ["_all"], ["_row"], "_place", ["_row"], salts)
    filled = pool.select("_row", _spread(F.col("_place"), ends, gaps).alias("shard"))
    out = stay.select("_row", "shard").unionByName(filled)
    for part in settled:
        out = out.unionByName(part)
    return out


def place(docs: DataFrame, shards: int = SHARDS, rounds: int = ROUNDS, group: Column | None = None) -> DataFrame:
    """(doc_id, size, text_crc32, shard, slot, _group) of every row of docs(doc_id, text); links join rows of equal `group`
    (by default equal texts)."""
    spark = docs.sparkSession
    text = F.coalesce("text", F.lit(""))
    facts = cut(docs.select("doc_id", (F.octet_length(text) + 8).cast("long").alias("size"), F.crc32(text.cast("binary")).alias("text_crc32"), (F.sha2(F.concat(F.when(F.col("text").isNull(), F.lit("0")).otherwise(F.lit("1")), text), 256) if group is None else group).alias("_group"), F.monotonically_increasing_id().alias("_row")))
    placed = propagate(facts.select("_row", "_group"), shards, rounds)
    full = cut(facts.join(placed, "_row"))
    return ranked(full, ["shard"], ["doc_id", "_row"], "slot", ["_row"], max(4, partitions(spark))).drop("_row")


def op8_balanced_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    out = place(table(spark, sf_dir, "documents"))
    return out.select("doc_id", "size", "text_crc32", F.lit("rows").alias("law"), "shard", "slot", F.lit(None).cast("int").alias("grown_shard"))
