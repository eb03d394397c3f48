"""Relations: where they are read from, their identity and tuple ids, and attributes derived for rules; scans and sinks."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid
from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

TID = "_tid"


@dataclass
class RelationSpec:
    """`id_col` identifies the entity, `tid` the tuple (an SQL expression); `derive` adds attributes for rules."""

    name: str
    id_col: str
    tid: str | None = None
    derive: dict[str, str] = field(default_factory=dict)

    def prepared(self, df: DataFrame) -> DataFrame:
        out = df.withColumns({k: F.expr(e) for k, e in self.derive.items()}) if self.derive else df
        return out.withColumn(TID, F.expr(self.tid or f"cast({self.id_col} as string)"))


LINE_TID = "concat_ws('|', l_orderkey, l_linenumber, l_partkey, cast(round(100 * l_extendedprice) as bigint))"
SPECS = {
    s.name: s
    for s in (
        RelationSpec("region", "r_regionkey"),
        RelationSpec("nation", "n_nationkey"),
        RelationSpec("customer", "c_custkey"),
        RelationSpec("supplier", "s_suppkey"),
        RelationSpec("part", "p_partkey", derive={"key_thousand": "floor(p_partkey / 1000)"}),
        RelationSpec("orders", "o_orderkey"),
        RelationSpec("lineitem", "l_orderkey", LINE_TID),
        RelationSpec("events", "event_id", derive={"ts_hour": "date_trunc('hour', ts)"}),
        RelationSpec("documents", "doc_id"),
        RelationSpec("labels", "doc_id"),
        RelationSpec("embeddings", "vec_id"),
        RelationSpec("pages", "page_id", derive={"url_lang": "regexp_extract(url, '^https?://[^/]+/([a-z]{2})/', 1)", "html_lang": "regexp_extract(html, '<html[^>]* lang=\"?([a-z]{2})', 1)"}),
        RelationSpec("benchmark", "item_id"),
        RelationSpec("conversations", "conv_id", "concat_ws('|', conv_id, turn)", {"next_turn": "turn + 1"}),
    )
}


class Database:
    """DataFrames by relation name, each with its tuple id."""

    def __init__(self, frames: dict[str, DataFrame], specs: dict[str, RelationSpec]):
        self.frames, self.specs = frames, specs

    @classmethod
    def read(cls, spark: SparkSession, sf_dir: str, names=None) -> Database:
        names = list(names or SPECS)
        return cls({n: SPECS[n].prepared(spark.read.parquet(f"{sf_dir}/{n}.parquet")) for n in names}, {n: SPECS[n] for n in names})

    @classmethod
    def of(cls, frames: dict[str, DataFrame], specs: dict[str, RelationSpec]) -> Database:
        return cls({n: specs[n].prepared(df) for n, df in frames.items()}, specs)

    def __getitem__(self, name: str) -> DataFrame:
        return self.frames[name]

    @property
    def types(self) -> dict[str, dict[str, str]]:
        return {n: dict(df.dtypes) for n, df in self.frames.items()}

    @property
    def ids(self) -> dict[str, str]:
        return {n: s.id_col for n, s in self.specs.items()}

    def replaced(self, **frames: DataFrame) -> Database:
        return Database({**self.frames, **frames}, self.specs)

    def size(self, names=None) -> int:
        return sum(self.frames[n].count() for n in (names or self.frames))


def shared_dir(spark: SparkSession) -> str:
    """Folder that driver and executors share: the checkpoint folder of the cluster. Only where none is configured (one
    machine, tests) a temporary one, which goes with the process."""
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        at = spark.conf.get("spark.checkpoint.dir", None)
        if not at:
            at = tempfile.mkdtemp(prefix="quarrel-")
            atexit.register(shutil.rmtree, at, ignore_errors=True)
        sc.setCheckpointDir(at)
    return sc.getCheckpointDir()


def stored(df: DataFrame, by: str | None = None) -> DataFrame:
    """Written to the shared folder and read again with its schema: lineage ends here, and it is counted and read cheaply."""
    at = f"{shared_dir(df.sparkSession)}/stored-{uuid.uuid4().hex}"
    (df.write.partitionBy(by) if by else df.write).parquet(at)
    return df.sparkSession.read.schema(df.schema).parquet(at)


def numeric(column: str | Column, kind: str) -> Column:
    """Position of an orderable value on a line of doubles; equal-order types only."""
    c = F.col(column) if isinstance(column, str) else column
    if kind.startswith("timestamp") or kind == "date":
        return F.unix_micros(c.cast("timestamp")).cast("double")
    return c.cast("double")


def round_trip(df: DataFrame, path: str, fmt: str, partition: list[str] | None = None) -> DataFrame:
    """Write and read again with the declared schema."""
    writer = df.write.mode("overwrite")
    if partition:
        writer = writer.partitionBy(*partition)
    writer.format(fmt).options(**({"header": "true"} if fmt == "csv" else {})).save(path)
    reader = df.sparkSession.read.schema(df.schema).format(fmt)
    return reader.options(**({"header": "true"} if fmt == "csv" else {})).load(path)


def read_jdbc(spark: SparkSession, url: str, table: str, column: str, low: int, high: int, parts: int, **options: str) -> DataFrame:
    """A relation of a database server, read in ranges of a key; its driver must be on the class path."""
    return spark.read.format("jdbc").options(url=url, dbtable=table, partitionColumn=column, lowerBound=low, upperBound=high, numPartitions=parts, **options).load()
