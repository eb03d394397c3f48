"""Classifier predicates: deterministic pairwise models with a native Column form, a plain Python form for tests, and,
where there is one, a blocking that loses no match (candidates by key instead of all pairs)."""

from __future__ import annotations

import json
import math
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..rules import ModelPred


def cosine(a: Column, b: Column) -> Column:
    wide = lambda x: F.transform(x, lambda v: v.cast("double"))
    dot = lambda x, y: F.aggregate(F.zip_with(x, y, lambda p, q: p * q), F.lit(0.0), lambda s, v: s + v)
    a, b = wide(a), wide(b)
    return dot(a, b) / (F.sqrt(dot(a, a)) * F.sqrt(dot(b, b)))


def tokens(text: Column) -> Column:
    """Distinct lower-case tokens, split at single spaces."""
    return F.array_distinct(F.split(F.lower(text), " "))


def jaccard(a: Column, b: Column) -> Column:
    """Of two token arrays."""
    both = F.size(F.array_intersect(a, b))
    return both / (F.size(a) + F.size(b) - both)


class Model:
    name = "model"

    def column(self, threshold: float | None, a: list[Column], b: list[Column]) -> Column:
        raise NotImplementedError

    def holds(self, threshold: float | None, a: tuple, b: tuple) -> bool:
        raise NotImplementedError

    def candidates(self, threshold: float | None, left: DataFrame, right: DataFrame) -> DataFrame | None:
        """Pairs (a, b) of row keys that may match, from rows (key, x); None if there is no lossless blocking."""
        return None

    #: Whether `measure` gives a number of each side that decides, by ranges, which ones can't match.
    measured = False

    #: Whether `keys` gives numbers that matching values share.
    keyed = False

    def measure(self, x: Column) -> Column:
        raise NotImplementedError

    def near(self, threshold: float | None, a: tuple, b: tuple) -> bool:
        """Whether two sides whose measures are in ranges a and b can match."""
        return True

    def keys(self, threshold: float | None, rows: DataFrame) -> Callable[[Column], Column]:
        """For rows (x), what gives (n, ks) of a value: two of them can match only if they share a number of `ks` and `alike`
        holds for their n."""
        raise NotImplementedError

    def alike(self, threshold: float | None, a: Column, b: Column) -> Column:
        raise NotImplementedError

    def validate(self, pairs: DataFrame, a: list[str], b: list[str], threshold: float | None) -> DataFrame:
        """Calibration on labelled pairs (column `same`): counts by label and answer."""
        hit = self.column(threshold, [F.col(x) for x in a], [F.col(x) for x in b])
        return pairs.groupBy("same", hit.alias("answer")).agg(F.count(F.lit(1)).alias("n"))


class Cosine(Model):
    name = "cosine"
    measured = True

    def measure(self, x):
        """Distance of the unit vector to the first axis."""
        unit = F.transform(x, lambda v: v.cast("double") / F.sqrt(F.aggregate(x, F.lit(0.0), lambda s, w: s + w.cast("double") * w.cast("double"))))
        return F.sqrt(F.greatest(F.lit(2.0) - 2 * F.get(unit, F.lit(0)), F.lit(0.0)))

    def near(self, threshold, a, b):
        """Unit vectors within sqrt(2 - 2 threshold) differ by no more in their distance to any point."""
        width = math.sqrt(max(2 - 2 * threshold, 0.0)) * (1 + 1e-9) + 1e-9
        return a[0] <= b[1] + width and b[0] <= a[1] + width

    def column(self, threshold, a, b):
        return cosine(a[0], b[0]) >= threshold

    def holds(self, threshold, a, b):
        dot = lambda x, y: sum(p * q for p, q in zip(x, y, strict=True))
        return dot(a[0], b[0]) / math.sqrt(dot(a[0], a[0]) * dot(b[0], b[0])) >= threshold

    def candidates(self, threshold, left, right):
        """Unit vectors within sqrt(2 - 2 threshold) differ by no more in their distance to a pivot: neighbouring bands."""
        width = math.sqrt(max(2 - 2 * threshold, 1e-12))

        def band(df):
            unit = F.transform("x", lambda v: v.cast("double") / F.sqrt(F.aggregate("x", F.lit(0.0), lambda s, w: s + w.cast("double") * w.cast("double"))))
            first = F.get(unit, F.lit(0))
            return df.select("key", F.floor(F.sqrt(F.greatest(F.lit(2.0) - 2 * first, F.lit(0.0))) / (width * (1 + 1e-9))).cast("int").alias("band"))

        near = band(right).withColumn("band", F.explode(F.array(F.col("band") - 1, F.col("band"), F.col("band") + 1)))
        return band(left).withColumnRenamed("key", "a").join(near.withColumnRenamed("key", "b"), "band").select("a", "b")


class Jaccard(Model):
    name = "jaccard"
    measured = keyed = True
    BUCKETS = 1 << 16

    def measure(self, x):
        return F.size(tokens(x)).cast("double")

    def near(self, threshold, a, b):
        """Sizes of similar sets are within the threshold of each other."""
        return a[1] >= b[0] * threshold - 1e-9 and b[1] >= a[0] * threshold - 1e-9

    def column(self, threshold, a, b):
        return jaccard(tokens(a[0]), tokens(b[0])) >= threshold

    def holds(self, threshold, a, b):
        x, y = set(a[0].lower().split(" ")), set(b[0].lower().split(" "))
        return len(x & y) / len(x | y) >= threshold

    def candidates(self, threshold, left, right):
        """Prefix filter: two sets of that similarity share one of their rarest |x| - ceil(t |x|) + 1 tokens, and their
        sizes are within the threshold. Tokens are compared in the order of rarity of both sides together."""
        def split(df):
            return df.where("x is not null").select("key", F.explode(tokens(F.col("x"))).alias("t"))

        words = split(left).unionByName(split(right))
        rarity = words.groupBy("t").agg(F.count(F.lit(1)).alias("df"))

        def prefix(df):
            rows = split(df).join(rarity, "t").groupBy("key").agg(F.array_sort(F.collect_list(F.struct("df", "t"))).alias("ts"))
            n = F.size("ts")
            most = n - F.ceil(n * threshold - 1e-9) + 1
            return rows.select("key", n.alias("n"), F.explode(F.slice("ts", F.lit(1), most.cast("int"))).alias("t")).select("key", "n", "t.t")

        a, b = prefix(left).withColumnsRenamed({"key": "a", "n": "na"}), prefix(right).withColumnsRenamed({"key": "b", "n": "nb"})
        close = (F.col("na") >= F.col("nb") * threshold - 1e-9) & (F.col("nb") >= F.col("na") * threshold - 1e-9)
        return a.join(b, "t").where(close).select("a", "b").distinct()


    def keys(self, threshold, rows):
        """The rarest tokens of each set (see `candidates`), as hashes: equal tokens have equal ones. Any order of tokens loses
        no match, so that of rarity is taken from counts of BUCKETS parts of the hashes, which the driver can hold."""
        at = lambda t: F.pmod(t, F.lit(self.BUCKETS)).cast("int")
        hashes = lambda x: F.transform(tokens(x), lambda t: F.xxhash64(t))
        counts = [0] * self.BUCKETS
        for r in rows.where("x is not null").select(F.explode(hashes(F.col("x"))).alias("t")).groupBy(at(F.col("t")).alias("b")).agg(F.count(F.lit(1)).alias("n")).collect():
            counts[r.b] = r.n
        held = F.from_json(F.lit(json.dumps(counts)), "array<bigint>")  # a literal, once the plan is optimised

        def of(x: Column) -> Column:
            n = F.size(tokens(x))
            most = (n - F.ceil(n * threshold - 1e-9) + 1).cast("int")
            rare = F.slice(F.array_sort(F.transform(hashes(x), lambda t: F.struct(F.get(held, at(t)).alias("n"), t.alias("t")))), F.lit(1), most)
            return F.when(x.isNotNull(), F.struct(n.alias("n"), F.array_distinct(F.transform(rare, lambda r: r["t"])).alias("ks")))

        return of

    def alike(self, threshold, a: Column, b: Column) -> Column:
        return (a >= b * threshold - 1e-9) & (b >= a * threshold - 1e-9)


class Edit(Model):
    """Levenshtein distance of at most `threshold`."""

    name = "edit"
    measured = True

    def measure(self, x):
        return F.length(x).cast("double")

    def near(self, threshold, a, b):
        return a[0] <= b[1] + threshold and b[0] <= a[1] + threshold

    def column(self, threshold, a, b):
        return F.levenshtein(a[0], b[0]) <= int(threshold)

    def holds(self, threshold, a, b):
        x, y = a[0], b[0]
        row = list(range(len(y) + 1))
        for i, c in enumerate(x, 1):
            row, old = [i], row
            for j, d in enumerate(y, 1):
                row.append(min(old[j] + 1, row[-1] + 1, old[j - 1] + (c != d)))
        return row[-1] <= threshold


class Contains(Model):
    """The second text stands somewhere in the first."""

    name = "contains"

    def column(self, threshold, a, b):
        return F.contains(a[0], b[0])

    def holds(self, threshold, a, b):
        return b[0] in a[0]

    def candidates(self, threshold, left, right):
        """All inner words of a passage are words of a text that holds it: its rarest one is enough. Passages of fewer
        than three words have none, and meet every text."""
        words = left.where("x is not null").select(F.col("key").alias("a"), F.explode(F.array_distinct(F.split("x", " "))).alias("t"))
        inner = right.where("x is not null").withColumn("ws", F.split("x", " ")).withColumn("m", F.size("ws"))
        asked = inner.where("m >= 3").select(F.col("key").alias("b"), F.explode(F.array_distinct(F.slice("ws", F.lit(2), F.col("m") - 2))).alias("t"))
        counts = words.join(asked.select("t").distinct(), "t", "left_semi").groupBy("t").agg(F.count(F.lit(1)).alias("df"))
        rare = asked.join(counts, "t", "left").groupBy("b").agg(F.min(F.struct(F.coalesce("df", F.lit(0)).alias("df"), "t")).alias("r")).select("b", "r.t")
        short = inner.where("m < 3").select(F.col("key").alias("b"))
        return words.join(rare, "t").select("a", "b").unionByName(left.select(F.col("key").alias("a")).join(short, F.lit(True)).select("a", "b"))


class Link(Model):
    """Whole-tuple link predictor: share of attributes that agree, by weight."""

    name = "link"

    def __init__(self, weights: tuple[float, ...] | None = None):
        self.weights = weights

    def _weights(self, n):
        return self.weights or (1.0,) * n

    def column(self, threshold, a, b):
        w = self._weights(len(a))
        agree = sum((F.when(x.eqNullSafe(y), F.lit(k)).otherwise(F.lit(0.0)) for x, y, k in zip(a, b, w, strict=True)), F.lit(0.0))
        return agree / F.lit(float(sum(w))) >= threshold

    def holds(self, threshold, a, b):
        w = self._weights(len(a))
        return sum(k for x, y, k in zip(a, b, w, strict=True) if x == y) / sum(w) >= threshold


class Logistic(Model):
    """Learned pair classifier on agreement features, frozen to a linear expression."""

    name = "logistic"

    def __init__(self, weights: list[float], bias: float):
        self.weights, self.bias = weights, bias

    @staticmethod
    def features(a: list[Column], b: list[Column]) -> list[Column]:
        return [F.coalesce((x == y).cast("double"), F.lit(0.0)) for x, y in zip(a, b, strict=True)]

    @classmethod
    def prepared(cls, x: Column) -> Column:
        """What the features need of a value: taken of each row, before rows are paired."""
        return x

    @classmethod
    def fit(cls, pairs: DataFrame, a: list[str], b: list[str], label: str = "same") -> Logistic:
        from pyspark.ml.classification import LogisticRegression
        from pyspark.ml.feature import VectorAssembler

        features = cls.features([F.col(x) for x in a], [F.col(x) for x in b])
        cols = [f"f{i}" for i in range(len(features))]
        data = pairs.select(F.col(label).cast("double").alias("label"), *[f.alias(c) for f, c in zip(features, cols, strict=True)])
        fitted = LogisticRegression(maxIter=50, regParam=0.01).fit(VectorAssembler(inputCols=cols, outputCol="features").transform(data))
        return cls([float(w) for w in fitted.coefficients], float(fitted.intercept))

    def column(self, threshold, a, b):
        score = sum((f * F.lit(w) for f, w in zip(self.features(a, b), self.weights, strict=True)), F.lit(self.bias))
        return score >= math.log(threshold / (1 - threshold)) if threshold else score >= 0

    def holds(self, threshold, a, b):
        score = self.bias + sum(w for x, y, w in zip(a, b, self.weights, strict=True) if x == y and x is not None)
        return score >= (math.log(threshold / (1 - threshold)) if threshold else 0)


class SummaryLogistic(Logistic):
    """Learned pair classifier on agreements and on how alike the values of each attribute are: edits over length, or the
    relative difference of numbers."""

    name = "summary_logistic"

    @classmethod
    def prepared(cls, x: Column) -> Column:
        return F.struct(x.alias("x"), x.cast("string").alias("s"), x.try_cast("double").alias("d"))

    @staticmethod
    def features(a: list[Column], b: list[Column]) -> list[Column]:
        """Of prepared values."""
        out = Logistic.features([x["x"] for x in a], [y["x"] for y in b])
        for x, y in zip(a, b, strict=True):
            s, t, u, v = x["s"], y["s"], x["d"], y["d"]
            words = 1 - F.levenshtein(s, t) / F.greatest(F.length(s), F.length(t), F.lit(1))
            numbers = F.greatest(1 - F.abs(u - v) / F.greatest(F.abs(u), F.abs(v), F.lit(1e-9)), F.lit(-1.0))
            # not greatest alone: it passes nulls over, and texts would all be alike
            out.append(F.when(u.isNotNull() & v.isNotNull(), numbers).otherwise(F.coalesce(words, F.lit(0.0))))
        return out

    def holds(self, threshold, a, b):
        raise NotImplementedError


class TextVector(Model):
    """Hashed character n-grams as a vector, compared by cosine: a stand-in for a trained text encoder."""

    name = "textvec"

    def __init__(self, n: int = 3, dim: int = 64):
        self.n, self.dim = n, dim

    def encode(self, text: Column) -> Column:
        n, dim = self.n, self.dim

        @F.arrow_udf("array<double>")
        def run(column):
            import numpy as np
            import pyarrow as pa
            from xxhash import xxh32_intdigest

            out = []
            for x in column:
                s = x.as_py()
                if s is None:
                    out.append(None)
                    continue
                v = np.zeros(dim)
                b = s.lower().encode()
                for i in range(max(len(b) - n + 1, 1)):
                    h = xxh32_intdigest(b[i : i + n])
                    v[h % dim] += 1 if h >> 31 else -1
                norm = np.linalg.norm(v)
                out.append((v / norm if norm else v).tolist())
            return pa.array(out, pa.list_(pa.float64()))

        return run(text)

    def column(self, threshold, a, b):
        return cosine(a[0], b[0]) >= threshold

    def holds(self, threshold, a, b):
        return Cosine().holds(threshold, a, b)


class UserModel(Model):
    """Any user function on two values, in Arrow batches."""

    name = "user"

    def __init__(self, fn: Callable[[object, object], bool]):
        self.fn = fn

    def column(self, threshold, a, b):
        fn = self.fn

        @F.arrow_udf("boolean")
        def run(x, y):
            import pyarrow as pa

            return pa.array([None if p is None or q is None else bool(fn(p, q)) for p, q in zip(x.to_pylist(), y.to_pylist(), strict=True)], pa.bool_())

        return run(a[0], b[0])

    def holds(self, threshold, a, b):
        return bool(self.fn(a[0], b[0]))


MODELS: dict[str, Model] = {m.name: m for m in (Cosine(), Jaccard(), Edit(), Contains(), Link(), TextVector())}


def plain(p: ModelPred, a: tuple, b: tuple) -> bool:
    return MODELS[p.model].holds(p.threshold, a, b)
