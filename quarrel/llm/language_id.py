"""Language identification by prediction by partial matching (PPM, escape method C with exclusion).

Every language has a context tree over bytes of order 0 to `order`. The trees are fitted once, on a bounded sample, and
then frozen: the code length of a byte then depends on its longest known context only, so all trees are laid out as one
automaton (state = longest context any language knows) with a table of code lengths by state, byte and language, and a
text is scored by table look-ups. The prediction is the language with the shortest code; the score is its posterior
probability under equal priors.

Defined results: a null text, or one without a letter, is `und` with score 0; ties go to the smaller language name;
with nothing to learn from, everything is `und`. Other columns, whatever their names, are left alone.
"""

from __future__ import annotations

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import arrow_text, table, text_blocks

UND = "und"
#: Expected number of texts of each language that the trees are fitted on; all of them where there are fewer.
SAMPLE_TEXTS = 600
ORDER = 3
BLOCK = 1 << 20


class Trees:
    """Frozen context trees of all languages. `counts` has (language index, order + 1 bytes, n); -1 stands before a text."""

    def __init__(self, langs: list[str], order: int, lang: np.ndarray, grams: np.ndarray, n: np.ndarray):
        self.langs, self.order = langs, order
        used = np.unique(grams[grams >= 0])
        self.symbol = np.full(257, len(used) + 1, np.int32)  # index -1 (=256) is the start
        self.symbol[used] = np.arange(1, len(used) + 1)
        self.symbol[256] = 0
        self.width = len(used) + 2
        self._tables(lang, self.symbol[grams], n)

    def _tables(self, lang: np.ndarray, g: np.ndarray, n: np.ndarray) -> None:
        a, d, langs = self.width, self.order, len(self.langs)
        states, parent, child = [np.zeros(len(g), np.int64)], [np.zeros(1, np.int64)], []
        total, level = 1, [np.array([0])]
        for k in range(1, d + 1):
            key, at = np.unique(states[-1] * a + g[:, d - k], return_inverse=True)
            child.append((key // a, key % a, total + np.arange(len(key))))
            parent.append(key // a)
            level.append(total + np.arange(len(key)))
            states.append(total + at)
            total += len(key)
        parent = np.concatenate(parent)
        self.dead = total
        self.child = np.full((total + 1, a), total, np.int32)
        for p, s, to in child:
            self.child[p, s] = to
        counts = np.zeros((total, langs, a), np.float32)
        for s in states:
            np.add.at(counts, (s, lang, g[:, d]), n)
        self.cost = np.empty((total * a, langs), np.float32)
        for k, own in enumerate(level):
            for at in range(0, len(own), 1000):
                self.cost[(own[at : at + 1000, None] * a + np.arange(a)).ravel()] = self._cost(counts, parent, own[at : at + 1000], k).transpose(0, 2, 1).reshape(-1, langs)

    @staticmethod
    def _cost(counts: np.ndarray, parent: np.ndarray, own: np.ndarray, order: int) -> np.ndarray:
        """Code lengths (nats) of all symbols in states of one order: try the longest context, escape to its suffix."""
        cur, spent = own, np.zeros((len(own), counts.shape[1], 1))
        out, seen = np.zeros((len(own), *counts.shape[1:])), np.zeros((len(own), *counts.shape[1:]), bool)
        for _ in range(order + 1):
            c = np.where(seen, 0, counts[cur])
            kinds, all_ = (c > 0).sum(-1, keepdims=True), c.sum(-1, keepdims=True)
            hit = c > 0
            with np.errstate(divide="ignore", invalid="ignore"):
                out = np.where(hit, spent - np.log(c / (all_ + kinds)), out)
                spent = spent + np.where(kinds > 0, -np.log(kinds / (all_ + kinds)), 0)
            seen |= hit
            cur = parent[cur]
        left = np.maximum(256 - seen.sum(-1, keepdims=True), 1)
        return np.where(seen, out, spent + np.log(left))

    def lengths(self, data: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """Code length in nats of every text under every language."""
        out = np.zeros((len(offsets) - 1, len(self.langs)))
        for at, end in text_blocks(offsets, BLOCK):
            if end == at + 1 and offsets[end] - offsets[at] > 2 * BLOCK:  # a very long text goes through in parts
                for lo in range(int(offsets[at]), int(offsets[end]), BLOCK):
                    keep = min(self.order, lo - int(offsets[at]))
                    hi = min(lo + BLOCK, int(offsets[end]))
                    out[at] += self._lengths(data[lo - keep : hi], np.array([0, hi - lo + keep]), keep)[0]
            else:
                out[at:end] = self._lengths(data[offsets[at] : offsets[end]], offsets[at : end + 1] - offsets[at], 0)
        return out

    def _lengths(self, data: np.ndarray, offsets: np.ndarray, known: int) -> np.ndarray:
        d, sizes = self.order, np.diff(offsets)
        first = offsets[:-1] + d * np.arange(1, len(sizes) + 1)  # of each text, after its own d starts
        s = np.zeros(len(data) + d * len(sizes), np.int32)
        put = np.arange(len(data)) + np.repeat(d * np.arange(1, len(sizes) + 1), sizes)
        s[put] = self.symbol[data]
        cur = state = np.zeros(len(data), np.int32)
        for k in range(1, d + 1):
            cur = self.child[cur, s[put - k]]
            state = np.where(cur != self.dead, cur, state)
        rows = self.cost[state.astype(np.int64) * self.width + s[put]]
        rows[:known] = 0
        out = np.zeros((len(sizes), len(self.langs)))
        if (full := sizes > 0).any():
            out[full] = np.add.reduceat(rows, offsets[:-1][full], axis=0, dtype=np.float64)
        return out


def _count(order: int, langs: list[str]):
    import pyarrow as pa

    def run(batches):
        for b in batches:
            data, offsets, _ = arrow_text(b.column("text"))
            of = b.column("lang").to_pylist()
            for at, end in text_blocks(offsets, BLOCK):
                sizes = np.diff(offsets[at : end + 1])
                part = data[offsets[at] : offsets[end]].astype(np.int64)
                s = np.full(len(part) + order * len(sizes), 256, np.int64)
                put = np.arange(len(part)) + np.repeat(order * np.arange(1, len(sizes) + 1), sizes)
                s[put] = part
                code = np.repeat(np.array([langs.index(x) for x in of[at:end]], np.int64), sizes)
                for k in range(order, -1, -1):
                    code = code * 257 + s[put - k]
                key, n = np.unique(code, return_counts=True)
                yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(n.astype(np.int64))], ["code", "n"])

    return run


def fit(docs: DataFrame, sample_texts: int = SAMPLE_TEXTS, order: int = ORDER) -> Trees | None:
    """Trees from `text` and non-null `lang` of a sample: distinct texts are taken by a hash of their content, at a rate that
    gives about `sample_texts` of each language, and all of a language that has fewer; copies count once. Counting is
    distributed; the driver gets distinct contexts only."""
    if order > 5:
        raise ValueError("order is 5 at most")
    full = docs.where("text is not null and lang is not null and text <> ''").select("text", "lang")
    sizes = {r.lang: max(r.n, 1) for r in full.groupBy("lang").agg(F.approx_count_distinct(F.xxhash64("text")).alias("n")).collect()}
    if not sizes:
        return None
    langs = sorted(sizes)
    rate = F.create_map(*[x for k in langs for x in (F.lit(k), F.lit(int(min(1.0, sample_texts / sizes[k]) * (1 << 32))))])
    drawn = full.where(F.pmod(F.xxhash64("text"), F.lit(1 << 32)) < rate[F.col("lang")]).distinct()
    rows = drawn.mapInArrow(_count(order, langs), "code long, n long").groupBy("code").agg(F.sum("n").alias("n")).toPandas()
    rows = rows.sort_values("code")
    code, grams = rows.code.to_numpy(), []
    for _ in range(order + 1):
        grams.append(code % 257)
        code = code // 257
    grams = np.stack(grams[::-1], 1)
    return Trees(langs, order, code, np.where(grams == 256, -1, grams), rows.n.to_numpy())


def predict(docs: DataFrame, trees: Trees | None, text: str = "text", into: str = "_language") -> DataFrame:
    """Add struct `into` with lang_pred, score and nats (code length of the winner)."""
    if trees is None:
        return docs.withColumn(into, F.struct(F.lit(UND).alias("lang_pred"), F.lit(0.0).alias("score"), F.lit(0.0).alias("nats")))
    held = docs.sparkSession.sparkContext.broadcast(trees)  # bounded by the sample that it was fitted on

    @F.arrow_udf("struct<lang_pred:string,score:double,nats:double>")
    def score(column):
        import pyarrow as pa

        trees = held.value
        data, offsets, _ = arrow_text(column)
        cost = trees.lengths(data, offsets)
        best = cost.argmin(1) if len(cost) else np.zeros(0, int)
        least = cost[np.arange(len(cost)), best]
        posterior = 1 / np.exp(np.clip(least[:, None] - cost, -700, 0)).sum(1)
        return pa.StructArray.from_arrays([pa.array(np.array(trees.langs, object)[best], pa.string()), pa.array(posterior), pa.array(least)], ["lang_pred", "score", "nats"])

    letters = F.coalesce(F.col(text).rlike(r"\p{L}"), F.lit(False))
    raw = docs.withColumn(into, score(F.col(text)))
    return raw.withColumn(into, F.struct(F.when(letters, F.col(into)["lang_pred"]).otherwise(F.lit(UND)).alias("lang_pred"), F.when(letters, F.col(into)["score"]).otherwise(F.lit(0.0)).alias("score"), F.when(letters, F.col(into)["nats"]).otherwise(F.lit(0.0)).alias("nats")))


def fold(doc_id="doc_id"):
    """0 for held-out documents, 1 to 4 for those that may be learned from."""
    return F.crc32(F.col(doc_id).cast("string").cast("binary")) % 5


def op4_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    trees = fit(docs.where(fold() != 0))
    out = predict(docs.select("doc_id", "text"), trees)
    return out.select("doc_id", F.coalesce(fold() == 0, F.lit(False)).alias("held_out"), F.col("_language.lang_pred").alias("lang_pred"), F.col("_language.score").alias("score"))
