"""A corpus made ready for training: language, near copies, repeated passages, packing.

Each stage takes what its predecessor kept, as a table of documents, and hands on a table of the same columns; the last
one hands on the places of all pieces in packed sequences.
"""

from __future__ import annotations

import uuid
from collections.abc import Callable

from pyspark.errors import AnalysisException
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from quarrel.llm import language_id, packing, recompression, simhash
from quarrel.llm.common import fresh, shared_dir, stored, table

#: Words that the pipeline's near-duplicate shingles take, and the Jaccard similarity from which two texts are near copies;
#: what such pairs link is one group.
SHINGLE, ALIKE = 5, 0.8
#: Files of one table that are numbered by a broadcast list (some 20 MB).
MOST_FILES = 100_000


def by_language(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents in one of the languages that the corpus names.

    Null and empty texts and texts without a letter go. Null ids, repeated rows and further columns of any name stay. Where
    no document names a language, none can be learned and all go; no documents give none."""
    into = fresh(docs.columns, "_language")
    trees = language_id.fit(docs)
    return language_id.predict(docs, trees, into=into).where(F.col(f"{into}.lang_pred") != language_id.UND).select(*docs.columns)


def numbered(docs: DataFrame, name: str) -> DataFrame:
    """`docs` with a unique number of each row that stays the same however often and in whatever parts it is read.

    Rows of Parquet files are numbered by file and place, so nothing is copied; the list of files with rows is
    broadcast, up to MOST_FILES. Any other table is stored first."""
    path, index = (fresh([*docs.columns, name], c) for c in ("_path", "_place"))
    files = []
    try:
        place = docs.select("*", F.col("_metadata.file_path").alias(path), F.col("_metadata.row_index").alias(index))
        files = sorted(r[0] for r in place.select(path).distinct().limit(MOST_FILES + 1).collect())
    except AnalysisException:
        pass  # not read from Parquet files
    if not 0 < len(files) <= MOST_FILES:
        return stored(docs.withColumn(name, F.monotonically_increasing_id()))
    named, number = fresh(place.columns, "_file"), fresh(place.columns, "_number")
    listed = docs.sparkSession.createDataFrame(list(zip(files, range(len(files)), strict=True)), f"`{named}` string, `{number}` long")
    known = place.join(F.broadcast(listed), F.col(path) == F.col(named), "left")
    key = F.shiftleft(F.coalesce(F.col(number), F.raise_error(F.lit("a file that wasn't listed")).cast("long")), 40) + F.col(index)
    return known.select(*docs.columns, key.alias(name))


def one_of_each(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """One row of each group of near copies: the one with the smallest id, rows without an id after all others; among rows
    of one id (repeated ones or other texts) the first stored.

    Texts without words are near nothing but each other. Every group keeps one row, whatever its ids; further columns of any
    name stay; no documents give none. "First stored" is by file name and place in it, where `docs` is read from files."""
    row = fresh(docs.columns, "_row")
    rows = numbered(docs, row)
    groups = simhash.similar_groups(rows.select(F.col(row).alias("key"), "text"), ALIKE, SHINGLE)
    named = groups.join(rows.select(F.col(row).alias("row"), F.col("doc_id").alias("id")), F.col("key") == F.col("row"))
    first = named.groupBy("component").agg(F.min(F.struct(F.col("id").isNull().alias("none"), "id", "row"))["row"].alias("first"))
    kept = first.select(F.col("first").alias(fresh([*docs.columns, row], "_first")))
    return rows.join(kept.hint("shuffle_hash"), rows[row] == kept[kept.columns[0]], "left_semi").select(*docs.columns)


def without_repeats(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Texts less the words of repeated windows; texts that lose nothing stay as they are, those that lose all go.

    Each row is judged by its own text: repeated rows of 35 words or more (none are left by the stage before) lose all.
    Null ids and further columns of any name stay; null and empty texts lose nothing and stay; no documents give none."""
    results = [fresh(docs.columns, c) for c in recompression.RESULTS]
    words, removed, _, left = results
    out = recompression.remove_repeats(docs, results=tuple(results))
    changed = F.col(removed) > 0
    out = out.where(~changed | (F.col(removed) < F.col(words)))
    new = out.withColumn("text", F.when(changed, F.col(left)).otherwise(F.col("text")))
    if "n_chars" in docs.columns:
        new = new.withColumn("n_chars", F.when(changed, F.length("text").cast("long")).otherwise(F.col("n_chars")))
    return new.select(*docs.columns)


def packed(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pieces of all documents in sequences of at most 1024 tokens; every row is packed, whatever its id; null and empty
    texts are their closing id; no documents give no pieces."""
    return packing.pack(packing.tokenize(docs))


Stage = Callable[[SparkSession, DataFrame, str], DataFrame]
STAGES: list[tuple[str, Stage]] = [
    ("language_id", by_language),
    ("simhash_near_dedup", one_of_each),
    ("substring_dedup", without_repeats),
    ("best_fit_packing", packed),
]
ORACLE_SQL: str | None = None


def run(spark: SparkSession, sf_dir: str) -> DataFrame:
    """All stages, each written and read again."""
    docs, at = table(spark, sf_dir, "documents"), f"{shared_dir(spark)}/pipeline-{uuid.uuid4().hex}"
    for name, stage in STAGES:
        stage(spark, docs, sf_dir).write.mode("overwrite").parquet(f"{at}/{name}")
        docs = spark.read.parquet(f"{at}/{name}")
    return docs
