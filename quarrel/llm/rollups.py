"""Token counts as delta-maintained rollups.

A batch of changes (documents that come, go, or are counted anew) becomes signed deltas of documents and tokens by source,
language and tokenizer version, pre-aggregated before the shuffle, and is stored in a folder named after the batch. A
batch is written aside and counts once its folder is renamed, which fails where the name is taken: what failed half-way
never counts, a batch that is sent again changes nothing, of two writers of one id the first counts. (The file system has
to rename folders at once, as HDFS does.) Totals are sums over the committed folders; `compact` folds those of one listing
into one that remembers the ids it holds. Coarser levels are sums of the finest one.

Defined results: null texts have no tokens; null sources and languages are groups of their own, told from the rows of
coarser levels by `level`; groups whose documents are all gone stay with zeros in the store and are left out of reports.
"""

from __future__ import annotations

import uuid
from functools import reduce

from py4j.protocol import Py4JJavaError
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, shared_dir, table

KEYS = ["source", "lang", "version"]
LEVELS = {"source,lang,version": KEYS, "source,version": ["source", "version"], "lang,version": ["lang", "version"], "version": ["version"]}
#: Tokenizer versions that count in the JVM; further ones are any Column that counts tokens.
WORDS = r"[^\x20\x09-\x0D]+"
PIECES = r"\p{L}+|\p{N}+|[^\x20\x09-\x0D\p{L}\p{N}]+"


def counted(pattern: str, text: str = "text") -> Column:
    return F.coalesce(F.regexp_count(F.col(text), F.lit(pattern)), F.lit(0)).cast("long")


def inserted(rows: DataFrame, version: str, tokens: Column) -> DataFrame:
    return rows.select("source", "lang", F.lit(version).alias("version"), F.lit(1).cast("long").alias("docs"), tokens.alias("tokens"))


def deleted(rows: DataFrame, version: str, tokens: Column) -> DataFrame:
    return inserted(rows, version, -tokens).withColumn("docs", -F.col("docs"))


def revised(rows: DataFrame, version: str, old: Column, new: Column) -> DataFrame:
    return inserted(rows, version, new - old).withColumn("docs", F.lit(0).cast("long"))


class Store:
    """Committed batches in a folder that driver and executors share."""

    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path

    def _publish(self, rows: DataFrame, name: str) -> bool:
        """Write rows aside and rename the folder, which fails where the name is taken: of several writers one counts."""
        sc, jvm = self.spark.sparkContext, self.spark._jvm
        aside, final = (jvm.org.apache.hadoop.fs.Path(f"{self.path}/{x}") for x in (f"_aside-{uuid.uuid4().hex}", name))
        rows.write.parquet(aside.toString())
        fs = aside.getFileSystem(self.spark._jsc.hadoopConfiguration())
        context = jvm.org.apache.hadoop.fs.FileContext.getFileContext(fs.getUri(), self.spark._jsc.hadoopConfiguration())
        rename = getattr(jvm.org.apache.hadoop.fs, "Options$Rename")
        try:
            context.rename(aside, final, sc._gateway.new_array(rename, 0))
        except Py4JJavaError as e:
            fs.delete(aside, True)
            if "FileAlreadyExistsException" in str(e.java_exception):
                return False
            raise
        return True

    def _folders(self) -> list[str]:
        root = self.spark._jvm.org.apache.hadoop.fs.Path(self.path)
        fs = root.getFileSystem(self.spark._jsc.hadoopConfiguration())
        if not fs.exists(root):
            return []
        found = sorted(n for f in fs.listStatus(root) if (n := f.getPath().getName()).startswith(("batch-", "base-")))
        bases = [f for f in found if f.startswith("base-")]
        return [*bases[-1:], *(f for f in found if f.startswith("batch-"))]

    def committed(self, folders: list[str] | None = None) -> set[str]:
        """Ids of all batches that count (in the folders of one listing)."""
        folders = self._folders() if folders is None else folders
        return {f.removeprefix("batch-") for f in folders if f.startswith("batch-")} | set(self._base_ids(folders))

    def commit(self, batch: str, changes: DataFrame) -> bool:
        """Add a batch of signed changes; False if a batch of this id has been added before, whatever it holds."""
        if batch in self.committed():
            return False
        delta = changes.groupBy(*KEYS).agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens"))
        return self._publish(delta.withColumn("batches", F.array(F.lit(batch))), f"batch-{batch}")

    def finest(self, folders: list[str] | None = None) -> DataFrame:
        folders, schema = self._folders() if folders is None else folders, "source string, lang string, version string, docs long, tokens long, batches array<string>"
        if not folders:
            return self.spark.createDataFrame([], schema)
        rows = [self.spark.read.schema(schema).parquet(f"{self.path}/{f}") for f in folders]
        base = set(self._base_ids(folders))
        rows = [r for r, f in zip(rows, folders, strict=True) if f.removeprefix("batch-") not in base]
        return reduce(DataFrame.unionByName, rows)

    def _base_ids(self, folders: list[str]) -> list[str]:
        return [r.batch for f in folders if f.startswith("base-") for r in self.spark.read.parquet(f"{self.path}/{f}").select(F.explode("batches").alias("batch")).distinct().collect()]

    def totals(self) -> DataFrame:
        """(level, source, lang, version, docs, tokens) at all levels."""
        fine = self.finest().groupBy(*KEYS).agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens"))
        spread = fine.withColumn("level", F.explode(F.array(*[F.lit(x) for x in LEVELS])))
        keep = lambda k: F.when(F.array_contains(F.split("level", ","), k), F.col(k)).alias(k)
        out = spread.groupBy("level", *[keep(k) for k in KEYS]).agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens"))
        return out.where("docs <> 0 or tokens <> 0")

    def compact(self) -> None:
        """Fold the batches of one listing into one base; batches that land meanwhile are counted beside it."""
        folders = self._folders()
        ids = sorted(self.committed(folders))
        if not any(f.startswith("batch-") for f in folders):
            return
        whole = self.finest(folders).groupBy(*KEYS).agg(F.sum("docs").alias("docs"), F.sum("tokens").alias("tokens"))
        self._publish(whole.withColumn("batches", F.array(*[F.lit(x) for x in ids])), f"base-{len(ids):09d}")


def op6_token_rollups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """A feed over all documents: they come, a second tokenizer is added, the first one's counts are revised (line ends
    become tokens), exact copies go; and one batch is sent twice."""
    docs = table(spark, sf_dir, "documents")
    facts = cut(docs.select("doc_id", "source", "lang", F.sha2(F.coalesce("text", F.lit("")), 256).alias("same"), counted(WORDS).alias("words"), counted(PIECES).alias("pieces"), counted("\n").alias("lines")))
    first = facts.groupBy("same").agg(F.min("doc_id").alias("first"))
    copies = cut(facts.join(first, "same").where("doc_id <> first"))
    words, more = F.col("words"), F.col("words") + F.col("lines")
    store = Store(spark, f"{shared_dir(spark)}/rollups-{uuid.uuid4().hex}")
    store.commit("1-come", inserted(facts, "words", words))
    store.commit("2-pieces", inserted(facts, "pieces", F.col("pieces")))
    store.commit("3-revised", revised(facts.where("lines > 0"), "words", words, more))
    gone = deleted(copies, "words", more).unionByName(deleted(copies, "pieces", F.col("pieces")))
    store.commit("4-gone", gone)
    store.commit("4-gone", gone)
    return store.totals()


OP6_SQL = r"""
WITH facts AS (
  SELECT doc_id, source, lang, coalesce(text, '') AS t,
    CAST(coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) AS BIGINT) AS words,
    CAST(coalesce(len(regexp_extract_all(text, '\p{L}+|\p{N}+|[^\x20\x09-\x0D\p{L}\p{N}]+')), 0) AS BIGINT) AS pieces,
    CAST(coalesce(len(regexp_extract_all(text, '\n')), 0) AS BIGINT) AS lines
  FROM documents),
kept AS (SELECT * FROM facts QUALIFY doc_id = min(doc_id) OVER (PARTITION BY t)),
long AS (
  SELECT source, lang, 'words' AS version, words + lines AS tokens FROM kept
  UNION ALL SELECT source, lang, 'pieces', pieces FROM kept)
SELECT CASE grouping(source) * 2 + grouping(lang) WHEN 0 THEN 'source,lang,version' WHEN 1 THEN 'source,version' WHEN 2 THEN 'lang,version' ELSE 'version' END AS level,
  source, lang, version, count(*) AS docs, CAST(sum(tokens) AS BIGINT) AS tokens
FROM long GROUP BY GROUPING SETS ((source, lang, version), (source, version), (lang, version), (version))
"""
