"""The methods that detection is compared with, in the form that the given tables allow."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions.models import Logistic, SummaryLogistic
from .plans.compile import detection_query, erroneous_tuples, long_form
from .rules import Rule, RuleSet, classify
from .sources.tables import TID, Database, stored


def _tuples(rules, db: Database) -> DataFrame:
    return erroneous_tuples(reduce(DataFrame.unionByName, [long_form(detection_query(r, db), r) for r in rules]))


def denial_constraints(rules: RuleSet, db: Database) -> DataFrame:
    """Rules without classifiers only."""
    return _tuples([r for r in rules if "dc" in classify(r, db.ids)], db)


def md_and_cfd(rules: RuleSet, db: Database) -> DataFrame:
    """Matching dependencies and conditional dependencies only (constant ones, on one tuple, included)."""
    kept = [r for r in rules if classify(r, db.ids) & {"md", "cfd"} or len(r.atoms) == 1 and not r.models]
    return _tuples(kept, db)


def match_with_negative(matching: Rule, negative: Rule, db: Database) -> DataFrame:
    """Pairs that match and that no negative rule forbids."""
    pairs = detection_query(matching, db)
    v, w = matching.vars
    forbidden = detection_query(negative, db)
    a, b = negative.vars
    kept = pairs.join(forbidden.select(F.col(a).alias(v), F.col(b).alias(w)), [v, w], "left_anti")
    return erroneous_tuples(long_form(kept, matching))


def statistical(db: Database, rel: str, x: str, y: str, top: int) -> DataFrame:
    """Dependence constraint between two attributes: tuples of the cells that add most to the deviation from dependence.
    Cells are ranked by how rare they are against what their row would lead one to expect."""
    df = db[rel]
    cells = df.groupBy(x, y).agg(F.count(F.lit(1)).alias("n"))
    rows, cols, all_ = cells.groupBy(x).agg(F.sum("n").alias("nx")), cells.groupBy(y).agg(F.sum("n").alias("ny")), df.count()
    full = cells.join(rows, x).join(cols, y).withColumn("expected", F.col("nx") * F.col("ny") / F.lit(max(all_, 1)))
    worst = full.withColumn("drop", (F.col("n") - F.col("expected")) ** 2 / F.col("expected")).where("n < expected").orderBy(F.desc("drop"), x, y).limit(top)
    return df.join(worst.select(x, y), [x, y], "left_semi").select(F.lit(rel).alias("rel"), F.col(TID).alias("tid"))


def statistical_rules(rules, db: Database, top: int = 5) -> DataFrame:
    """For each rule on one relation a dependence between the attributes that its body and its head compare; tuples of the
    cells that add most to the deviation from it. Numbers are cut into ranges of even depth first."""
    out, done = [], set()
    for r in rules:
        if len({a.rel for a in r.atoms}) != 1:
            continue
        rel, head = r.atoms[0].rel, sorted({a for _, a in r.head.terms})
        body = sorted({a for p in r.body for _, a in p.terms} - set(head)) or sorted(c for c, k in db.types[rel].items() if k.startswith("string") and c not in (TID, *head))[:1]
        for x in body:
            for y in head:
                if (rel, x, y) not in done:
                    done.add((rel, x, y))
                    out.append(statistical(db.replaced(**{rel: in_ranges(db[rel], [x, y])}), rel, x, y, top))
    return reduce(DataFrame.unionByName, out).distinct()


def in_ranges(df: DataFrame, cols: list[str], k: int = 10, many: int = 50) -> DataFrame:
    """Numbers of more than `many` values as the number of their range; others as they are."""
    for c in cols:
        if dict(df.dtypes)[c] in ("int", "bigint", "double") and df.agg(F.approx_count_distinct(c)).first()[0] > many:
            ends = sorted(set(df.approxQuantile(c, [i / k for i in range(1, k)], 0.001)))
            df = df.withColumn(c, sum((F.when(F.col(c) >= e, 1).otherwise(0) for e in ends), F.lit(0)))
    return df


def chi_square(db: Database, rel: str, x: str, y: str) -> DataFrame:
    """Chi-square of two attributes, from their contingency table."""
    df = db[rel]
    cells = df.groupBy(x, y).agg(F.count(F.lit(1)).alias("n"))
    nx, ny = cells.groupBy(x).agg(F.sum("n").alias("nx")), cells.groupBy(y).agg(F.sum("n").alias("ny"))
    grid = nx.join(ny, F.lit(True)).alias("g").join(cells.alias("c"), (F.col("c." + x) == F.col("g." + x)) & (F.col("c." + y) == F.col("g." + y)), "left")
    n = cells.agg(F.sum("n").alias("t"))
    e = F.col("nx") * F.col("ny") / F.col("t")
    return grid.join(n, F.lit(True)).agg(F.round(F.sum((F.coalesce(F.col("n"), F.lit(0)) - e) ** 2 / e), 6).alias("chi2"))


def learned_matcher(db: Database, rel: str, block: list[str], attrs: list[str], truth: DataFrame, train_per_mille: int = 100, by: str = "agreement") -> DataFrame:
    """Pairs of a block that a logistic model, fitted on a share of the truth, takes for one entity; none if that share knows
    but one class. Its features are agreements, or with by="summary" how alike the values of each attribute are."""
    kind = {"agreement": Logistic, "summary": SummaryLogistic}[by]
    side = lambda v: db[rel].select(F.col(TID).alias(f"{v}_{TID}"), *[F.col(c).alias(f"{v}__{c}") for c in block], *[kind.prepared(F.col(c)).alias(f"{v}_{c}") for c in attrs])
    # pairs are many more than rows: tasks are counted, not sized, and the rows of a block are dealt out in parts to meet all others
    parts, n = 4, int(db[rel].sparkSession.conf.get("spark.sql.shuffle.partitions"))
    a = side("a").withColumn("a__part", F.pmod(F.xxhash64(f"a_{TID}"), F.lit(parts)).cast("int"))
    b = side("b").withColumn("b__part", F.explode(F.array(*[F.lit(i) for i in range(parts)])))
    keys = [*block, "part"]
    a, b = (df.repartition(n, *[f"{v}__{c}" for c in keys]) for df, v in ((a, "a"), (b, "b")))
    pairs = a.join(b, reduce(lambda p, q: p & q, [F.col(f"a__{c}") == F.col(f"b__{c}") for c in keys])).where(F.col(f"a_{TID}") < F.col(f"b_{TID}"))
    known = truth.select(F.least("tid_a", "tid_b").alias("_x"), F.greatest("tid_a", "tid_b").alias("_y"), F.lit(1.0).alias("same"))
    labelled = pairs.join(known, (F.col(f"a_{TID}") == F.col("_x")) & (F.col(f"b_{TID}") == F.col("_y")), "left").withColumn("same", F.coalesce("same", F.lit(0.0)))
    # stored, so that the pairs of the blocks are made once for all rounds of the fit
    sample = stored(labelled.where(F.pmod(F.xxhash64(f"a_{TID}", f"b_{TID}"), F.lit(1000)) < train_per_mille).select(*[f"{v}_{c}" for v in "ab" for c in attrs], "same"))
    if sample.select("same").distinct().count() < 2:
        return db[rel].limit(0).select(F.lit(rel).alias("rel"), F.col(TID).alias("tid"))
    model = kind.fit(sample, [f"a_{c}" for c in attrs], [f"b_{c}" for c in attrs])
    hit = pairs.where(model.column(None, [F.col(f"a_{c}") for c in attrs], [F.col(f"b_{c}") for c in attrs]))
    return hit.select(F.lit(rel).alias("rel"), F.explode(F.array(f"a_{TID}", f"b_{TID}")).alias("tid")).distinct()


def _cell_features(df: DataFrame, key: str, col: str, others: list[str]) -> DataFrame:
    """Frequency of a value, of its format, and of its company in another attribute."""
    text = F.col(col).cast("string")
    mask = F.regexp_replace(F.regexp_replace(text, "[0-9]+", "9"), "[A-Za-z]+", "a")
    own = df.select(key, TID, F.col(col).alias("v"), mask.alias("m"), *others)
    n = df.count()
    value, format_ = own.groupBy("v").agg((F.count(F.lit(1)) / F.lit(max(n, 1))).alias("f_value")), own.groupBy("m").agg((F.count(F.lit(1)) / F.lit(max(n, 1))).alias("f_mask"))
    out = own.join(value, "v").join(format_, "m")
    for i, o in enumerate(others):
        pair, alone = own.groupBy("v", o).agg(F.count(F.lit(1)).alias("np")), own.groupBy(o).agg(F.count(F.lit(1)).alias("no"))
        out = out.join(pair.join(alone, o).select("v", o, (F.col("np") / F.col("no")).alias(f"f_{i}")), ["v", o])
    return out


def learned_cells(db: Database, rel: str, key: str, col: str, others: list[str], truth: DataFrame, label_per_mille: int = 20, active_per_mille: int = 80) -> DataFrame:
    """Cells that a logistic model on frequency features takes for wrong; fitted on labelled cells, then once more with
    those it was least sure of. None if the labelled cells are of one class."""
    from pyspark.ml.classification import LogisticRegression
    from pyspark.ml.feature import VectorAssembler
    from pyspark.ml.functions import vector_to_array

    cells = _cell_features(db[rel], key, col, others)
    wrong = truth.where((F.col("rel") == rel) & (F.col("col") == col)).select(F.col("tid").alias(TID), F.lit(1.0).alias("label"))
    data = cells.join(wrong, TID, "left").withColumn("label", F.coalesce("label", F.lit(0.0)))
    feats = ["f_value", "f_mask", *[f"f_{i}" for i in range(len(others))]]
    data = VectorAssembler(inputCols=feats, outputCol="features").transform(data)
    u = F.pmod(F.xxhash64(TID), F.lit(1000))
    first = data.where(u < label_per_mille)
    if first.select("label").distinct().count() < 2:
        return db[rel].limit(0).select(F.lit(rel).alias("rel"), F.col(TID).alias("tid"))
    weigh = lambda df: df.withColumn("w", F.when(F.col("label") == 1, 20.0).otherwise(1.0))
    fit = lambda df: LogisticRegression(maxIter=30, regParam=0.001, weightCol="w").fit(weigh(df))
    model = fit(first)
    doubt = F.abs(vector_to_array("probability")[1] - 0.5)
    scored = model.transform(data).withColumn("doubt", doubt)
    edge = scored.approxQuantile("doubt", [active_per_mille / 1000], 0.001)[0]
    more = scored.where((F.col("doubt") <= edge) | (u < label_per_mille)).select(*data.columns)
    if more.select("label").distinct().count() == 2:
        model = fit(more.unionByName(first).dropDuplicates([TID]))
    return model.transform(data).where("prediction = 1").select(F.lit(rel).alias("rel"), F.col(TID).alias("tid"))


def ensemble(db: Database, rel: str, cols: list[str], truth: DataFrame | None = None, rare_per_mille: int = 2, labels: int = 5) -> DataFrame:
    """Several cheap detectors (rare value, rare format, far from the middle) give each cell a vector of bits; cells of a
    column with one vector are a cluster. With `truth`, up to `labels` cells of each cluster are labelled, and the label of
    most of them is that of the cluster (wrong, if they are split evenly); without it, a cluster is wrong if at least half of
    the detectors suspect it."""
    df, n, out = db[rel], db[rel].count(), []
    for c in cols:
        text = F.col(c).cast("string")
        mask = F.regexp_replace(F.regexp_replace(text, "[0-9]+", "9"), "[A-Za-z]+", "a")
        rows = df.select(TID, F.col(c).alias("v"), mask.alias("m"))
        value, format_ = rows.groupBy("v").agg(F.count(F.lit(1)).alias("nv")), rows.groupBy("m").agg(F.count(F.lit(1)).alias("nm"))
        votes = [(F.col("nm") * 1000 < rare_per_mille * n * 3).cast("int")]
        if value.count() * 10 < n:
            votes.append((F.col("nv") * 1000 < rare_per_mille * n * 3).cast("int"))
        if dict(df.dtypes)[c] in ("int", "bigint", "double"):
            lo, hi = df.approxQuantile(c, [0.01, 0.99], 0.001)
            votes.append(((F.col("v") < lo - (hi - lo) / 2) | (F.col("v") > hi + (hi - lo) / 2)).cast("int"))
        bits = rows.join(value, "v").join(format_, "m").select(TID, sum((b * (1 << i) for i, b in enumerate(votes)), F.lit(0)).alias("bits"))
        wrong = _wrong_clusters(bits, c, rel, len(votes), truth, labels)
        out.append(bits.where(F.col("bits").isin(wrong)).select(F.lit(rel).alias("rel"), F.col(TID).alias("tid")))
    return reduce(DataFrame.unionByName, out).distinct()


def _wrong_clusters(bits: DataFrame, col: str, rel: str, width: int, truth: DataFrame | None, labels: int) -> list[int]:
    """Vectors that count as wrong: there are 2 ** width at most."""
    if truth is None:
        return [b for b in range(1 << width) if 2 * b.bit_count() >= width]
    known = truth.where((F.col("rel") == rel) & (F.col("col") == col)).select(F.col("tid").alias(TID), F.lit(1).alias("bad"))
    hashed = F.xxhash64(TID)
    asked = bits.groupBy("bits", F.pmod(hashed, F.lit(labels)).alias("_turn")).agg(F.min(F.struct(hashed.alias("h"), TID)).alias("least"))
    asked = asked.select("bits", F.col(f"least.{TID}").alias(TID)).join(known, TID, "left")
    return [r.bits for r in asked.groupBy("bits").agg(F.count(F.lit(1)).alias("n"), F.count("bad").alias("bad")).collect() if 2 * r.bad >= r.n]
