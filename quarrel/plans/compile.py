"""Serial detection: a rule becomes one join query whose rows are its violations.

Equalities between variables are join keys, everything else is a filter as soon as its variables are there, classifiers
come last. Catalyst does the rest.
"""

from __future__ import annotations

from functools import reduce
from operator import and_

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ..functions.models import MODELS
from ..rules import CmpAttr, CmpConst, ModelPred, Predicate, Rule, purpose, validate
from ..sources.tables import TID, Database


def name(var: str, attr: str) -> str:
    return f"{var}__{attr}"


def compare(a: Column, op: str, b: Column) -> Column:
    return {"=": a == b, "!=": a != b, "<": a < b, "<=": a <= b, ">": a > b, ">=": a >= b}[op]


def condition(p: Predicate) -> Column:
    """Over columns named <var>__<attr>."""
    if isinstance(p, CmpConst):
        return compare(F.col(name(p.var, p.attr)), p.op, F.lit(p.const))
    if isinstance(p, CmpAttr):
        return compare(F.col(name(p.v1, p.a1)), p.op, F.col(name(p.v2, p.a2)))
    hit = MODELS[p.model].column(p.threshold, [F.col(name(p.v1, a)) for a in p.attrs1], [F.col(name(p.v2, a)) for a in p.attrs2])
    return hit if p.positive else ~hit


def variables(p: Predicate) -> set[str]:
    return {v for v, _ in p.terms}


def side(rule: Rule, var: str, df: DataFrame, extra: list[str] = ()) -> DataFrame:
    """The columns of one variable, filtered by what only it decides."""
    attrs = sorted({a for v, a in rule.occurrences if v == var})
    out = df.select(F.col(TID).alias(var), *[F.col(a).alias(name(var, a)) for a in attrs], *extra)
    own = [condition(p) for p in rule.conflict_condition if variables(p) == {var} and not isinstance(p, ModelPred)]
    return out.where(reduce(and_, own)) if own else out


def join_order(rule: Rule, bound: set[str] = frozenset(), first: str | None = None) -> list[str]:
    """Variables that aren't bound, each joined by an equality with those before it, where the rule has one."""
    edges = [variables(p) for p in rule.conflict_condition if isinstance(p, CmpAttr) and p.op == "=" and p.v1 != p.v2]
    consts = {p.var for p in rule.conflict_condition if isinstance(p, CmpConst) and p.op == "="}
    left, order = [v for v in rule.vars if v not in bound and v != first], [first] if first else []
    while left:
        before = set(bound) | set(order)
        linked = [v for v in left if any(v in e and e & before for e in edges)]
        pick = next((v for v in linked or left if v in consts), (linked or left)[0])
        order.append(pick)
        left.remove(pick)
    return order


def _joined(rule: Rule, frames: dict[str, DataFrame], out: DataFrame | None, bound: set[str], done: set, first: str | None = None, small=None) -> DataFrame:
    """Join the variables that aren't bound yet, each with all conditions that it completes, beginning with `first`. What is
    joined so far goes through `small` before each join: it may be stored, counted and broadcast."""
    todo = [p for p in rule.conflict_condition if p not in done and (len(variables(p)) > 1 or isinstance(p, ModelPred))]
    for v in join_order(rule, bound, first):
        if small and out is not None:
            out = small(out, len(bound) == 1)
        own = side(rule, v, frames[v])
        bound = bound | {v}
        ready = [p for p in todo if variables(p) <= bound]
        todo = [p for p in todo if p not in ready]
        plain = [condition(p) for p in ready if not isinstance(p, ModelPred)]
        learned = [condition(p) for p in ready if isinstance(p, ModelPred)]
        if out is None:
            out, rest = own, plain + learned
        else:
            out, rest = out.join(own, reduce(and_, plain) if plain else F.lit(True)), learned
        if rest:
            out = out.where(reduce(and_, rest))
    return out.select(*rule.vars)


def detection_query(rule: Rule, db: Database, atoms: dict[str, DataFrame] | None = None) -> DataFrame:
    """One column of tuple ids for each variable. `atoms` may replace the relation of a variable (old or new tuples)."""
    frames = {v: (atoms or {}).get(v, db[rule.rel(v)]) for v in rule.vars}
    return _joined(rule, frames, None, set(), set())


def detect_native(rule: Rule, db: Database, atoms: dict[str, DataFrame] | None = None) -> DataFrame:
    """The plan for large data: candidates by the classifier's own lossless blocking where the body has one that links
    two variables, range cells where nothing but inequalities link them, else the plain join with AQE."""
    frames = {v: (atoms or {}).get(v, db[rule.rel(v)]) for v in rule.vars}
    for p in rule.body:
        if not (isinstance(p, ModelPred) and p.positive and p.v1 != p.v2):
            continue
        rows = lambda v, a: frames[v].select(F.col(TID).alias("key"), F.col(a).alias("x"))
        pairs = MODELS[p.model].candidates(p.threshold, rows(p.v1, p.attrs1[0]), rows(p.v2, p.attrs2[0]))
        if pairs is None:
            continue
        a, b, both = side(rule, p.v1, frames[p.v1]), side(rule, p.v2, frames[p.v2]), {p.v1, p.v2}
        met = pairs.withColumnsRenamed({"a": "_a", "b": "_b"})
        out = a.join(met, F.col(p.v1) == F.col("_a")).join(b, F.col("_b") == F.col(p.v2)).drop("_a", "_b")
        ready = [q for q in rule.conflict_condition if variables(q) <= both and (len(variables(q)) > 1 or isinstance(q, ModelPred))]
        ready.sort(key=lambda q: isinstance(q, ModelPred))
        return _joined(rule, frames, out.where(reduce(and_, [condition(q) for q in ready])), both, set(ready))
    linked = {v for p in rule.conflict_condition if isinstance(p, CmpAttr) and p.op == "=" for v in variables(p)}
    if len(rule.vars) == 2 and not linked and not atoms:
        from .blocks import detect_cells

        return detect_cells(rule, db)
    return detection_query(rule, db, atoms)


def long_form(wide: DataFrame, rule: Rule) -> DataFrame:
    """(rule_id, var, rel, tid): a row for each tuple of each violation."""
    parts = F.array(*[F.struct(F.lit(v).alias("var"), F.lit(rule.rel(v)).alias("rel"), F.col(v).alias("tid")) for v in rule.vars])
    return wide.select(F.lit(rule.id).alias("rule_id"), F.explode(parts).alias("x")).select("rule_id", "x.var", "x.rel", "x.tid")


def detect_serial(rules, db: Database, out: str = "long", how=detection_query):
    """All rules, one after the other: a long table, or wide tables by rule."""
    for r in rules:
        validate(r, db.types)
    wide = {r.id: how(r, db) for r in rules}
    if out == "wide":
        return wide
    return reduce(DataFrame.unionByName, [long_form(wide[r.id], r) for r in rules])


def detect_fds(df: DataFrame, fds: list[tuple[list[str], str]]) -> DataFrame:
    """Tuples that break functional dependencies of one relation, in one query: (fd, tid). All dependencies share one
    expand and one aggregation; only keys with two values or more are joined back."""
    def key(lhs):
        return F.when(reduce(and_, [F.col(c).isNotNull() for c in lhs]), F.to_json(F.struct(*lhs)))

    # NaN equals itself and -0.0 equals 0.0 in comparisons, and JSON of a double tells them apart as Spark's hash does
    each = df.select(F.explode(F.array(*[F.struct(F.lit(i).alias("fd"), key(lhs).alias("k"), F.to_json(F.struct(rhs)).alias("v"), F.col(rhs).isNull().alias("none"), F.col(TID).alias("tid")) for i, (lhs, rhs) in enumerate(fds)])).alias("x")).select("x.*").where("k is not null and not none")
    bad = each.groupBy("fd", "k").agg(F.min("v").alias("lo"), F.max("v").alias("hi")).where("lo <> hi").select("fd", "k")
    return each.join(bad, ["fd", "k"], "left_semi").select("fd", "tid").distinct()


def as_fd(rule: Rule) -> tuple[tuple[str, ...], str] | None:
    """(left side, right side) if the rule is a functional dependency of one relation."""
    if len(rule.atoms) != 2 or rule.models or len({a.rel for a in rule.atoms}) != 1 or not rule.body:
        return None
    same = [p for p in (*rule.body, rule.head) if isinstance(p, CmpAttr) and p.op == "=" and p.a1 == p.a2 and p.v1 != p.v2]
    return (tuple(p.a1 for p in rule.body), rule.head.a1) if len(same) == len(rule.body) + 1 else None


def violation_counts(rules, db: Database) -> DataFrame:
    """(rule_id, n) of many rules. Rules on single tuples of one relation share a scan; a dependency needs no pairs, only
    the sizes of its keys and of the values in them, and dependencies of one key share an aggregation; rules of the same
    joins share these."""
    rules = [validate(r, db.types) for r in rules]
    parts, fds, single, rest = [], {}, {}, []
    for r in rules:
        fd = as_fd(r)
        if fd and not db.types[r.atoms[0].rel][fd[1]].startswith(("double", "float")):
            fds.setdefault((r.atoms[0].rel, fd[0]), []).append((r.id, fd[1]))
        elif len(r.atoms) == 1 and not r.models:
            single.setdefault(r.atoms[0].rel, []).append(r)
        else:
            rest.append(r)

    def spread(row: DataFrame, ids: list[str]) -> DataFrame:
        pairs = F.array(*[F.struct(F.lit(k).alias("rule_id"), F.coalesce(F.col(f"_{i}"), F.lit(0)).cast("long").alias("n")) for i, k in enumerate(ids)])
        return row.select(F.explode(pairs).alias("x")).select("x.*")

    for rel, own in single.items():
        rows = db[rel].withColumns({name(r.vars[0], a): F.col(a) for r in own for _, a in r.occurrences})
        parts.append(spread(rows.agg(*[F.count_if(reduce(and_, [condition(p) for p in r.conflict_condition])).alias(f"_{i}") for i, r in enumerate(own)]), [r.id for r in own]))
    for (rel, lhs), own in fds.items():
        key = [f"_l{i}" for i in range(len(lhs))]
        each = F.explode(F.array(*[F.struct(F.lit(k).alias("k"), F.col(c).cast("string").alias("v")) for k, c in own])).alias("x")
        rows = db[rel].where(reduce(and_, [F.col(c).isNotNull() for c in lhs])).select(*[F.col(c).alias(x) for c, x in zip(lhs, key, strict=True)], each)
        sizes = rows.where("x.v is not null").groupBy(*key, F.col("x.k").alias("_k"), F.col("x.v").alias("_v")).agg(F.count(F.lit(1)).alias("_m"))
        keys = sizes.groupBy(*key, "_k").agg(F.sum("_m").alias("_s"), F.sum(F.col("_m") * F.col("_m")).alias("_q"))
        found = keys.groupBy(F.col("_k").alias("k")).agg(F.sum(F.col("_s") * F.col("_s") - F.col("_q")).alias("n"))
        ids = db[rel].sparkSession.createDataFrame([(k,) for k, _ in own], "rule_id string")
        parts.append(ids.join(found, F.col("rule_id") == F.col("k"), "left").select("rule_id", F.coalesce("n", F.lit(0)).cast("long").alias("n")))
    # rules that differ in constants and one-variable conditions only: one join, counted by all of them
    joins: dict[tuple, list[Rule]] = {}
    for r in rest:
        links = tuple(p for p in r.conflict_condition if isinstance(p, CmpAttr) and p.op == "=" and p.v1 != p.v2)
        key = (r.atoms, links) if links and not r.models else (r.id,)
        joins.setdefault(key, []).append(r)
    for own in joins.values():
        if len(own) == 1:
            parts.append(detection_query(own[0], db).agg(F.count(F.lit(1)).alias("n")).select(F.lit(own[0].id).alias("rule_id"), "n"))
            continue
        parts.append(spread(_shared_join(own, db), [r.id for r in own]))
    return reduce(DataFrame.unionByName, parts)


def _shared_join(rules: list[Rule], db: Database) -> DataFrame:
    """One row with the number of violations of each rule (_0, _1, ...) that join the same variables by the same equalities.
    A tuple takes part if one of the rules could use it."""
    first = rules[0]
    out, bound = None, set()
    links = [p for p in first.conflict_condition if isinstance(p, CmpAttr) and p.op == "=" and p.v1 != p.v2]
    for v in join_order(first):
        attrs = sorted({a for r in rules for u, a in r.occurrences if u == v})
        own = db[first.rel(v)].select(*[F.col(a).alias(name(v, a)) for a in attrs])
        use = [[condition(p) for p in r.conflict_condition if variables(p) == {v}] for r in rules]
        if all(use):
            own = own.where(reduce(lambda a, b: a | b, [reduce(and_, u) for u in use]))
        bound = bound | {v}
        ready = [condition(p) for p in links if variables(p) <= bound and v in variables(p)]
        out = own if out is None else out.join(own, reduce(and_, ready) if ready else F.lit(True))
    return out.agg(*[F.count_if(reduce(and_, [condition(p) for p in r.conflict_condition])).alias(f"_{i}") for i, r in enumerate(rules)])


def has_violation(rules, db: Database) -> bool:
    return any(not detection_query(r, db).limit(1).isEmpty() for r in rules)


def satisfies(rules, db: Database) -> bool:
    return not has_violation(rules, db)


def erroneous_tuples(vio: DataFrame) -> DataFrame:
    return vio.select("rel", "tid").distinct()


def erroneous_by_semi_join(rule: Rule, db: Database) -> DataFrame:
    """Tuples in violations of a rule over two variables, without listing the pairs."""
    first, second = rule.vars
    out = []
    for v, w in ((first, second), (second, first)):
        a, b = side(rule, v, db[rule.rel(v)]), side(rule, w, db[rule.rel(w)])
        many = [condition(p) for p in rule.conflict_condition if len(variables(p)) > 1]
        out.append(a.join(b, reduce(and_, many), "left_semi").select(F.lit(rule.rel(v)).alias("rel"), F.col(v).alias("tid")))
    return out[0].unionByName(out[1]).distinct()


def order_rule_tuples(df: DataFrame, by: str, value: str, keys: list[str] = ()) -> DataFrame:
    """Tuples in violations of `a.by < b.by => a.value <= b.value` in two sweeps instead of all pairs: a tuple is in one
    if a value before it is larger or one after it is smaller. Extremes of ranges of `by` are summed up first, so the
    sweep over all data is distributed."""
    from pyspark.sql.window import Window

    level = df.groupBy(*keys, by).agg(F.max(value).alias("_hi"), F.min(value).alias("_lo"))
    spark = df.sparkSession
    n = max(1, int(spark.conf.get("spark.sql.shuffle.partitions")))
    cuts = level.stat.approxQuantile(by, [i / n for i in range(1, n)], 1 / (10 * n)) if n > 1 else []
    part = F.size(F.filter(F.array(*[F.lit(c) for c in sorted(set(cuts))]), lambda c: c <= F.col(by).cast("double"))) if cuts else F.lit(0)
    level = level.withColumn("_part", part)
    parts = level.groupBy(*keys, "_part").agg(F.max("_hi").alias("_h"), F.min("_lo").alias("_l"))
    before, after = Window.partitionBy(*keys).orderBy("_part").rowsBetween(Window.unboundedPreceding, -1), Window.partitionBy(*keys).orderBy("_part").rowsBetween(1, Window.unboundedFollowing)
    parts = parts.select(*keys, "_part", F.max("_h").over(before).alias("_hb"), F.min("_l").over(after).alias("_la"))
    w1 = Window.partitionBy(*keys, "_part").orderBy(by).rowsBetween(Window.unboundedPreceding, -1)
    w2 = Window.partitionBy(*keys, "_part").orderBy(by).rowsBetween(1, Window.unboundedFollowing)
    seen = level.join(F.broadcast(parts) if not keys else parts, [*keys, "_part"]).select(*keys, by, F.greatest(F.max("_hi").over(w1), "_hb").alias("_before"), F.least(F.min("_lo").over(w2), "_la").alias("_after"))
    return df.join(seen, [*keys, by]).where((F.col("_before") > F.col(value)) | (F.col("_after") < F.col(value))).select(F.col(TID).alias("tid"))


def summary(vio: DataFrame) -> DataFrame:
    """Distinct tuples by rule and relation, with sums."""
    return vio.groupBy("rule_id", "rel", "tid").count().rollup("rule_id", "rel").agg(F.count(F.lit(1)).alias("n_tuples"), F.sum("count").alias("n_places"))


def explain_violations(wide: DataFrame, rule: Rule, db: Database) -> DataFrame:
    """Each violation with the values of its tuples that the rule looks at."""
    out = wide
    for v in rule.vars:
        attrs = sorted({a for u, a in rule.occurrences if u == v})
        own = db[rule.rel(v)].select(F.col(TID).alias(f"_{v}"), F.to_json(F.struct(*attrs)).alias(f"{v}_values"))
        out = out.join(own, F.col(v) == F.col(f"_{v}")).drop(f"_{v}")
    return out.select(F.lit(rule.id).alias("rule_id"), *[c for v in rule.vars for c in (v, f"{v}_values")])


def to_sql(rule: Rule, db: Database) -> str:
    """The detection query as SQL text over views with prepared relations (classifiers by their SQL names)."""
    def lit(x):
        return "'" + x.replace("'", "''") + "'" if isinstance(x, str) else repr(x)

    def cond(p):
        if isinstance(p, CmpConst):
            return f"{p.var}.{p.attr} {p.op} {lit(p.const)}"
        if isinstance(p, CmpAttr):
            return f"{p.v1}.{p.a1} {p.op} {p.v2}.{p.a2}"
        call = f"{p.model}({', '.join([f'{p.v1}.{a}' for a in p.attrs1] + [f'{p.v2}.{a}' for a in p.attrs2])}, {p.threshold})"
        return call if p.positive else f"NOT {call}"

    tables = ", ".join(f"{a.rel} AS {a.var}" for a in rule.atoms)
    columns = ", ".join(f"{v}.{TID} AS {v}" for v in rule.vars)
    where = " AND ".join(cond(p) for p in rule.conflict_condition)
    return f"SELECT {columns} FROM {tables} WHERE {where}"


def sql_violations(text: str, db: Database, rule_id: str = "rule") -> DataFrame:
    """Violations of a rule given as text, through Spark SQL."""
    from ..rules import parse_rule

    rule = validate(parse_rule(text, rule_id), db.types)
    frames = {a.rel: db[a.rel] for a in rule.atoms}
    spark = next(iter(frames.values())).sparkSession
    return spark.sql(_bound(to_sql(rule, db), frames), **frames)


def _bound(sql: str, frames: dict[str, DataFrame]) -> str:
    """Relations as parameters of spark.sql, so no view is registered."""
    head, tail = sql.split(" FROM ", 1)
    tables, where = tail.split(" WHERE ", 1)
    for rel in sorted(frames, key=len, reverse=True):
        tables = ", ".join(f"{{{rel}}} AS {t.split(' AS ')[1]}" if t.split(" AS ")[0] == rel else t for t in tables.split(", "))
    return f"{head} FROM {tables} WHERE {where}"


def match_table(model: str, threshold: float | None, left: DataFrame, a: str, right: DataFrame, b: str) -> DataFrame:
    """(tid_a, tid_b): a classifier evaluated once, for all rules that use it on these attributes."""
    rows = lambda df, x: df.select(F.col(TID).alias("key"), F.col(x).alias("x"))
    pairs = MODELS[model].candidates(threshold, rows(left, a), rows(right, b))
    one, two = left.select(F.col(TID).alias("tid_a"), F.col(a).alias("_x")), right.select(F.col(TID).alias("tid_b"), F.col(b).alias("_y"))
    if pairs is None:
        met = one.join(two, F.lit(True))
    else:
        met = one.join(pairs, F.col("tid_a") == F.col("a")).join(two, F.col("b") == F.col("tid_b"))
    return met.where(MODELS[model].column(threshold, [F.col("_x")], [F.col("_y")])).select("tid_a", "tid_b")


def purposes(rules, db: Database) -> dict[str, str]:
    return {r.id: purpose(r, db.ids) for r in rules}
