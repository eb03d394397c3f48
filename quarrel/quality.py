"""Noise with known truth, and accuracy against it."""

from __future__ import annotations

from dataclasses import dataclass
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .sources.tables import TID, Database

#: Fixed values of the integer hash that Spark and SQL engines share.
HASH_FACTOR, HASH_MODULUS = 48271, 2147483647


def h(key: Column, salt: int) -> Column:
    """0 to 999."""
    return (key * F.lit(HASH_FACTOR) + F.lit(salt)) % F.lit(HASH_MODULUS) % F.lit(1000)


@dataclass
class Change:
    """Cells of `col` get `value` (an SQL expression) where h(key, salt) < per_mille."""

    rel: str
    key: str
    col: str
    value: str
    salt: int
    per_mille: int = 6


#: The changes of the accuracy runs: evidence against each is local to a key, a constant or another relation.
CHANGES = [
    Change("orders", "o_orderkey", "o_orderstatus", "'X'", 100),
    Change("customer", "c_custkey", "c_acctbal", "-10000.0 - abs(c_acctbal)", 300),
    Change("part", "p_partkey", "p_retailprice", "p_retailprice + 0.15", 11),
    Change("part", "p_partkey", "p_size", "p_size + 100", 700),
]
COPIES = {"customer": ("c_custkey", 17, 50, 1_000_000)}


def inject(db: Database, changes: list[Change] = CHANGES, copies: dict = COPIES) -> tuple[Database, DataFrame, DataFrame]:
    """The database with errors, changed cells (rel, tid, col, origin) and pairs of copies (rel, tid_a, tid_b)."""
    frames, cells, pairs = dict(db.frames), None, None
    for c in changes:
        hit = h(F.col(c.key), c.salt) < c.per_mille
        own = db[c.rel].where(hit).select(F.lit(c.rel).alias("rel"), F.col(TID).alias("tid"), F.lit(c.col).alias("col"), F.lit("injected").alias("origin"))
        cells = own if cells is None else cells.unionByName(own)
        kind = dict(db.types[c.rel])[c.col]
        frames[c.rel] = frames[c.rel].withColumn(c.col, F.when(hit, F.expr(c.value)).otherwise(F.col(c.col)).cast(kind))
    for rel, (key, salt, per_mille, shift) in copies.items():
        hit = h(F.col(key), salt) < per_mille
        made = frames[rel].where((F.col(key) < shift) & hit).withColumn(key, F.col(key) + shift).withColumn(TID, F.col(key).cast("string"))
        own = made.select(F.lit(rel).alias("rel"), (F.col(key) - shift).cast("string").alias("tid_a"), F.col(TID).alias("tid_b"))
        pairs = own if pairs is None else pairs.unionByName(own)
        frames[rel] = frames[rel].unionByName(made)
    return Database(frames, db.specs), cells, pairs


def truth_tuples(cells: DataFrame, pairs: DataFrame) -> DataFrame:
    """(rel, tid): tuples with a changed cell or of a pair of copies."""
    both = pairs.select("rel", F.explode(F.array("tid_a", "tid_b")).alias("tid"))
    return cells.select("rel", "tid").unionByName(both).distinct()


def accuracy(found: DataFrame, truth: DataFrame) -> DataFrame:
    """One row: tuples found, true and both, precision, recall and F (0 where undefined)."""
    a = found.select("rel", "tid").distinct().withColumn("_f", F.lit(1))
    b = truth.select("rel", "tid").distinct().withColumn("_t", F.lit(1))
    joined = a.join(b, ["rel", "tid"], "full")
    n = joined.agg(F.count("_f").alias("found"), F.count("_t").alias("true"), F.count(F.col("_f") + F.col("_t")).alias("hits"))
    ratio = lambda x, y: F.when(F.col(y) > 0, F.col(x) / F.col(y)).otherwise(F.lit(0.0))
    p, r = ratio("hits", "found"), ratio("hits", "true")
    f = F.when(p + r > 0, 2 * p * r / (p + r)).otherwise(F.lit(0.0))
    return n.select("found", "true", "hits", F.round(p, 6).alias("precision"), F.round(r, 6).alias("recall"), F.round(f, 6).alias("f_measure"))


def accuracy_by_origin(found: DataFrame, truth: DataFrame) -> DataFrame:
    """A row for each origin of errors in truth(rel, tid, origin): found tuples that are errors of another origin only count
    neither for nor against."""
    found = found.select("rel", "tid").distinct()
    every, out = truth.select("rel", "tid").distinct(), []
    for origin in sorted(r.origin for r in truth.select("origin").distinct().collect()):
        own = truth.where(F.col("origin") == origin)
        others = every.join(own, ["rel", "tid"], "left_anti")
        out.append(accuracy(found.join(others, ["rel", "tid"], "left_anti"), own).select(F.lit(origin).alias("origin"), "*"))
    return reduce(DataFrame.unionByName, out)


def relative_gain(ours: list[float], others: list[float]) -> float:
    """Mean of F / F' - 1 over data sets."""
    return sum(a / b - 1 for a, b in zip(ours, others, strict=True)) / len(ours)


def speedup(seconds: dict[int, float]) -> dict[int, float]:
    """Time on one processor over time on n."""
    return {n: seconds[1] / t for n, t in seconds.items()}
