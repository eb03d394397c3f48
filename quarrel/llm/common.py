"""Helpers that the corpus operators share: shared storage, blocks of text, ranks without a global sort, components."""

from __future__ import annotations

import tempfile
import uuid
from collections.abc import Callable, Iterator

import numpy as np
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T
from pyspark.sql.window import Window


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share; a folder of this machine only where none is configured (tests)."""
    sc = spark.sparkContext
    found = sc.getCheckpointDir()
    if not found:
        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp(prefix="quarrel-"))
        found = sc.getCheckpointDir()
    return found


def cut(df: DataFrame) -> DataFrame:
    """Materialise in the shared folder, so that lineage ends here and lost executors cost nothing before it."""
    shared_dir(df.sparkSession)
    return df.checkpoint(eager=True)


#: Folders that tables of a loop go to, the innermost last.
_SCRATCH: list[str] = []


def stored(df: DataFrame) -> DataFrame:
    """The same as a table in the shared folder: for loops, as each checkpoint still drags the statistics of the one before."""
    at = f"{_SCRATCH[-1] if _SCRATCH else shared_dir(df.sparkSession)}/round-{uuid.uuid4().hex}"
    df.write.parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


def kept_only(spark: SparkSession, make: Callable[[], DataFrame]) -> DataFrame:
    """What `make` returns, stored; the tables that it stored on the way are deleted."""
    at = f"{shared_dir(spark)}/scratch-{uuid.uuid4().hex}"
    _SCRATCH.append(at)
    try:
        out = make()
    finally:
        _SCRATCH.pop()
    out = stored(out)
    path = spark._jvm.org.apache.hadoop.fs.Path(at)
    path.getFileSystem(spark._jsc.hadoopConfiguration()).delete(path, True)
    return out


def fresh(columns: list[str], name: str) -> str:
    """`name`, or what follows it that isn't a column yet (names are compared as Spark does, in any case)."""
    taken = {c.lower() for c in columns}
    while name.lower() in taken:
        name += "_"
    return name


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions"))


def text_blocks(offsets: np.ndarray, most: int) -> Iterator[tuple[int, int]]:
    """Row ranges whose texts add up to about `most` bytes; a longer text is a range of its own."""
    at, n = 0, len(offsets) - 1
    while at < n:
        end = int(np.searchsorted(offsets, offsets[at] + most, "right")) - 1
        end = min(max(end, at + 1), n)
        yield at, end
        at = end


def arrow_text(column) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Bytes, offsets (rows + 1) and the mask of null rows of an Arrow string column; nulls are empty."""
    import pyarrow as pa
    import pyarrow.compute as pc

    if isinstance(column, pa.ChunkedArray):
        column = column.combine_chunks()
        if isinstance(column, pa.ChunkedArray):
            column = pa.concat_arrays(column.chunks) if column.num_chunks else pa.array([], pa.string())
    nulls = np.asarray(pc.is_null(column))
    column = pc.fill_null(column.cast(pa.large_binary()), b"")
    _, offs, data = column.buffers()
    offsets = np.frombuffer(offs, np.int64, len(column) + 1, column.offset * 8) if len(column) else np.zeros(1, np.int64)
    return (np.frombuffer(data, np.uint8) if data else np.zeros(0, np.uint8)), offsets, nulls


def ranked(df: DataFrame, keys: list[str], order: list[str | Column], name: str, salt_on: list[str], salts: int) -> DataFrame:
    """Add `name`: gapless ranks from 0 inside `keys`, without bringing a key's rows to one task.

    Rows of a key are spread over `salts` buckets by a hash of `salt_on`; ranks are those of the bucket plus the
    sizes of the buckets before it. Order is by bucket, then by `order`: total and repeatable if `order` is unique.
    """
    salt, size, before, rank = (fresh([*df.columns, name], c) for c in ("_salt", "_size", "_before", "_rank"))
    salted = df.withColumn(salt, F.pmod(F.xxhash64(*salt_on), F.lit(salts)).cast("int"))
    sizes = salted.groupBy(*keys, salt).agg(F.count(F.lit(1)).alias(size))
    earlier = Window.partitionBy(*keys).orderBy(salt).rowsBetween(Window.unboundedPreceding, -1)
    sizes = sizes.select(*keys, salt, F.coalesce(F.sum(size).over(earlier), F.lit(0)).alias(before))
    own = salted.withColumn(rank, F.row_number().over(Window.partitionBy(*keys, salt).orderBy(*order)))
    joined = own.alias("o").join(sizes.alias("s"), [F.col(f"o.{k}").eqNullSafe(F.col(f"s.{k}")) for k in [*keys, salt]])
    return joined.select(*[F.col(f"o.`{c}`") for c in df.columns], (F.col(rank) - 1 + F.col(before)).cast("long").alias(name))


def local_components(a: np.ndarray, b: np.ndarray, n: int) -> np.ndarray:
    """Smallest index reachable of each of n vertices, over edges held in memory."""
    label = np.arange(n)
    while len(a):
        low = np.minimum(label[a], label[b])
        np.minimum.at(label, a, low)
        np.minimum.at(label, b, low)
        while not np.array_equal(nxt := label[label], label):
            label = nxt
        keep = label[a] != label[b]
        if not keep.any():
            break
        # hooks of roots: an edge between two trees joins the larger root to the smaller one
        a, b = a[keep], b[keep]
        ra, rb = label[a], label[b]
        np.minimum.at(label, np.maximum(ra, rb), np.minimum(ra, rb))
        while not np.array_equal(nxt := label[label], label):
            label = nxt
    return label


def components(edges: DataFrame, most_rounds: int = 60) -> DataFrame:
    """(v, component): smallest vertex reachable, for every vertex of `edges` (a long, b long).

    Randomised contraction: in each round every vertex moves to the one of least hash among itself and its neighbours
    (another hash each round, so that paths shrink as fast as stars), edges are rewritten and loops and repeats fall away.
    All joins and sums are hashed on a vertex and pre-aggregated; a hub costs a row for each task.
    """
    live = stored(edges.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    labels = stored(live.select(F.col("a").alias("v")).union(live.select("b")).distinct().select("v", F.col("v").alias("at")))
    for k in range(most_rounds):
        if live.isEmpty():
            break
        both = live.union(live.select("b", "a"))
        own = lambda c, k=k: F.struct(F.xxhash64(F.lit(k), c).alias("h"), F.col(c).alias("v"))
        step = stored(both.groupBy(F.col("a").alias("_from")).agg(F.min(F.least(own("a"), own("b"))).alias("m")).select("_from", F.col("m.v").alias("_to")))
        labels = stored(labels.join(step, labels["at"] == step._from, "left").select("v", F.coalesce("_to", "at").alias("at")))
        moved = live.join(step, live.a == step._from).select(F.col("_to").alias("a"), "b")
        moved = moved.join(step, moved.b == step._from).select("a", F.col("_to").alias("b"))
        live = stored(moved.where("a <> b").select(F.least("a", "b").alias("a"), F.greatest("a", "b").alias("b")).distinct())
    else:
        raise RuntimeError(f"components did not settle in {most_rounds} rounds")
    least = labels.groupBy(F.col("at").alias("_at")).agg(F.min("v").alias("component"))
    return labels.join(least, labels["at"] == least._at).select("v", "component")


def long_of(x: np.ndarray) -> np.ndarray:
    return np.ascontiguousarray(x).view(np.int64)


LONG = T.LongType()
