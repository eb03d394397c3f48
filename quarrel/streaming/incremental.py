"""Detection on streams: violations maintained batch by batch, and the windowed and stateful forms around it."""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.delta import Update, delta_serial
from ..rules import Rule
from ..sources.tables import SPECS, TID, Database

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
ORACLES: dict[str, str] = {}


class Maintained:
    """Violations of a rule while one of its relations grows: each micro-batch adds the violations that its new tuples
    bring, in a folder named after the batch, so a batch that is replayed writes the same folder again."""

    def __init__(self, rule: Rule, db: Database, rel: str, path: str):
        self.rule, self.db, self.rel, self.path = rule, db, rel, path

    def _seen(self, spark: SparkSession, batch: int) -> DataFrame:
        """Tuples of earlier batches."""
        schema = self.db[self.rel].schema
        kept = [f"{self.path}/tuples/batch={i}" for i in range(batch)]
        return spark.read.schema(schema).parquet(*kept) if kept else spark.createDataFrame([], schema)

    def __call__(self, batch: DataFrame, batch_id: int) -> None:
        spark = batch.sparkSession
        old = self._seen(spark, batch_id)
        new = SPECS[self.rel].prepared(batch).select(*self.db[self.rel].columns).dropDuplicates([TID]).join(old.select(TID), TID, "left_anti").select(*self.db[self.rel].columns)
        new.write.mode("overwrite").parquet(f"{self.path}/tuples/batch={batch_id}")
        new = spark.read.schema(self.db[self.rel].schema).parquet(f"{self.path}/tuples/batch={batch_id}")
        plus, _ = delta_serial(self.rule, Update(self.db.replaced(**{self.rel: old}), {self.rel: new}, {}))
        plus.write.mode("overwrite").parquet(f"{self.path}/violations/batch={batch_id}")

    def violations(self, spark: SparkSession) -> DataFrame:
        return spark.read.parquet(f"{self.path}/violations").select(*self.rule.vars)


def start_stream(rule: Rule, db: Database, rel: str, stream: DataFrame, path: str):
    """Start maintenance; `Maintained(...).violations` reads the state."""
    state = Maintained(rule, db, rel, path)
    return state, stream.writeStream.foreachBatch(state).option("checkpointLocation", f"{path}/progress").trigger(availableNow=True).start()


def _folder(spark: SparkSession) -> str:
    sc = spark.sparkContext
    if not sc.getCheckpointDir():
        import tempfile

        sc.setCheckpointDir(spark.conf.get("spark.checkpoint.dir", None) or tempfile.mkdtemp())
    return f"{sc.getCheckpointDir()}/stream-{uuid.uuid4().hex}"


def _events(spark: SparkSession, sf_dir: str, files: int = 4) -> tuple[DataFrame, str]:
    """The events as a stream of files, in order of time."""
    at = _folder(spark)
    events = spark.read.parquet(f"{sf_dir}/events.parquet")
    bounds = events.approxQuantile("event_id", [i / files for i in range(1, files)], 0.0)
    part = F.size(F.filter(F.array(*[F.lit(b) for b in bounds]), lambda b: b < F.col("event_id")))
    for i in range(files):
        events.where(part == i).coalesce(1).write.mode("append").parquet(f"{at}/in")
    return spark.readStream.schema(events.schema).option("maxFilesPerTrigger", 1).parquet(f"{at}/in"), at


def _drain(spark: SparkSession, df: DataFrame, at: str, mode: str) -> DataFrame:
    """Run to the end of the input; appended rows, or the last state of each key."""
    state = f"{at}/out"
    if mode == "append":
        df.writeStream.outputMode("append").format("parquet").option("path", state).option("checkpointLocation", f"{at}/p").trigger(availableNow=True).start().awaitTermination()
        return spark.read.schema(df.schema).parquet(state)

    def keep(batch, batch_id):
        batch.write.mode("overwrite").parquet(f"{state}/v={batch_id}")
        keep.last = batch_id

    keep.last = 0
    df.writeStream.outputMode("complete").foreachBatch(keep).option("checkpointLocation", f"{at}/p").trigger(availableNow=True).start().awaitTermination()
    return spark.read.schema(df.schema).parquet(f"{state}/v={keep.last}")


def st(key: str, sql: str | None = None):
    def put(f):
        QUERIES[key] = f
        if sql:
            ORACLES[key] = sql
        return f

    return put


@st("st_tumbling", "SELECT time_bucket(INTERVAL 1 HOUR, ts) AS start, event_type, count(*) AS n FROM events GROUP BY ALL")
def _tumbling(spark, sf_dir):
    s, at = _events(spark, sf_dir)
    agg = s.groupBy(F.window("ts", "1 hour"), "event_type").agg(F.count(F.lit(1)).alias("n"))
    return _drain(spark, agg.select(F.col("window.start").alias("start"), "event_type", "n"), at, "complete")


@st("st_sliding", "SELECT b - INTERVAL (i) HOUR AS start, count(*) AS n FROM (SELECT time_bucket(INTERVAL 1 HOUR, ts) AS b, unnest([0, 1]) AS i FROM events) GROUP BY 1")
def _sliding(spark, sf_dir):
    s, at = _events(spark, sf_dir)
    agg = s.groupBy(F.window("ts", "2 hours", "1 hour")).agg(F.count(F.lit(1)).alias("n"))
    return _drain(spark, agg.select(F.col("window.start").alias("start"), "n"), at, "complete")


@st("st_session", "WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS new FROM events), g AS (SELECT user_id, ts, sum(new) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM e) SELECT user_id, min(ts) AS start, count(*) AS n FROM g GROUP BY user_id, s")
def _session(spark, sf_dir):
    s, at = _events(spark, sf_dir)
    agg = s.groupBy(F.session_window("ts", "30 minutes"), "user_id").agg(F.count(F.lit(1)).alias("n"))
    return _drain(spark, agg.select("user_id", F.col("session_window.start").alias("start"), "n"), at, "complete")


@st("st_dedup_watermark", "SELECT event_id, event_type FROM events")
def _dedup(spark, sf_dir):
    s, at = _events(spark, sf_dir)
    # event times of watermarks carry a zone; what was read has none
    return _drain(spark, s.withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "1 day").dropDuplicatesWithinWatermark(["event_id"]).select("event_id", "event_type"), at, "append")


@st("st_stream_static_join", "SELECT event_id, c_mktsegment FROM events JOIN customer ON user_id = c_custkey WHERE c_acctbal < 0")
def _static(spark, sf_dir):
    s, at = _events(spark, sf_dir)
    bad = spark.read.parquet(f"{sf_dir}/customer.parquet").where("c_acctbal < 0")
    return _drain(spark, s.join(bad, F.col("user_id") == F.col("c_custkey")).select("event_id", "c_mktsegment"), at, "append")


@st("st_state_fd", "SELECT user_id, count(DISTINCT event_type) AS kinds FROM events GROUP BY user_id HAVING count(DISTINCT event_type) > 1")
def _fd(spark, sf_dir):
    """Keys that have been seen with two values or more."""
    s, at = _events(spark, sf_dir)
    agg = s.groupBy("user_id").agg(F.size(F.collect_set("event_type")).cast("long").alias("kinds"))
    return _drain(spark, agg, at, "complete").where("kinds > 1")


@st("st_incremental_rules", "SELECT CAST(a.event_id AS VARCHAR) AS a, CAST(b.event_id AS VARCHAR) AS b FROM events a JOIN events b ON a.user_id = b.user_id WHERE a.event_type = 'signup' AND b.event_type = 'purchase' AND a.ts > b.ts")
def _rules(spark, sf_dir):
    from ..catalog import RULES

    s, at = _events(spark, sf_dir)
    state, query = start_stream(RULES["conf_signup_first"], Database.read(spark, sf_dir, ["events"]), "events", s, at)
    query.awaitTermination()
    return state.violations(spark)
