"""Incremental detection: what insertions add to the violations and what deletions take away.

Joins begin at the changed tuples, which are stored and counted, and broadcast if they are few; so are intermediate results
where a rule has more relations. Old relations are then scanned, but neither sorted nor shuffled, and deleted tuples are
left out of the few results instead of the relations. Where the violations of the old data are stored, deletions need no
rule at all. `Detector` keeps ranges, sizes and violations from one update to the next.
"""

from __future__ import annotations

from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..rules import Rule
from ..sources.tables import TID, Database, stored
from .blocks import PlanReport, Ranges, cost_product, run_blocks
from .compile import _joined, detection_query

#: Rows of changed tuples or intermediate results that are broadcast (columns of one rule: some 20 MB); more are shuffled.
FEW = 200_000


def small(df: DataFrame, seed: bool) -> DataFrame:
    """Counted, and broadcast if it is few rows; an intermediate result is stored first, so that it is made once."""
    kept = df if seed else stored(df)
    return F.broadcast(kept) if kept.count() <= FEW else kept


def seeded_query(rule: Rule, frames: dict[str, DataFrame], first: str) -> DataFrame:
    """Violations with the join beginning at one variable, whose tuples are few."""
    return _joined(rule, frames, None, set(), set(), first, small)


def split(delta: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Insertions and deletions of (op, columns of the relation)."""
    return delta.where("op = 'ins'").drop("op", "_seq"), delta.where("op = 'del'").drop("op", "_seq")


def normalize(delta: DataFrame, old: DataFrame, keys: list[str], order: str | None = None) -> DataFrame:
    """The update that has the same effect: last insertion of each key, deletions of what is there, no pairs that cancel.
    An insertion over a present key replaces it; replaced tuples that don't change are left out."""
    columns = [c for c in delta.columns if c not in ("op", order)]
    if order:
        last = Window.partitionBy(*keys).orderBy(F.col(order).desc(), F.col("op").desc())
        delta = delta.withColumn("_n", F.row_number().over(last)).where("_n = 1").drop("_n", order)
    else:  # a deletion and an insertion of a key are a modification
        last = Window.partitionBy(*keys).orderBy(F.col("op").desc(), *columns)
        delta = delta.withColumn("_n", F.row_number().over(last)).where("_n = 1").drop("_n")
    ins = delta.where("op = 'ins'")
    same = [F.col(f"n.{c}").eqNullSafe(F.col(f"o.{c}")) for c in columns]
    fresh = ins.alias("n").join(old.select(*columns).alias("o"), same, "left_anti").select("op", *columns)
    gone = old.select(*columns).join(delta.select(*keys).distinct(), keys, "left_semi")
    kept = ins.select(*columns)
    removed = gone.alias("n").join(kept.alias("o"), same, "left_anti").select(F.lit("del").alias("op"), *columns)
    return fresh.unionByName(removed)


def retained(old: DataFrame, deletions: DataFrame) -> DataFrame:
    return old.join(deletions.select(TID).distinct(), TID, "left_anti")


def apply(old: DataFrame, insertions: DataFrame, deletions: DataFrame) -> DataFrame:
    return retained(old, deletions).unionByName(insertions)


def composites(rule: Rule) -> list[tuple[bool, ...]]:
    """All choices of old and new tuples by variable with a new one at least."""
    k = len(rule.vars)
    return [tuple(bool(bits >> i & 1) for i in range(k)) for bits in range(1, 1 << k)]


def contributed(rule: Rule, base: Database, new: dict[str, DataFrame], form: str = "telescoped", query: Callable = detection_query, gone: dict[str, DataFrame] | None = None) -> DataFrame:
    """Violations of base and new tuples together with a new tuple at least. `composite`: one query for each choice of old
    and new; `telescoped`: one for each variable, the first new one; `seeded`: the same with joins that begin at it.
    Base and new tuples must not overlap; base tuples in `gone` don't count."""
    gone = gone or {}
    whole = {v: base[rule.rel(v)] for v in rule.vars}
    old = whole if form == "seeded" else {v: retained(f, gone[rule.rel(v)]) if rule.rel(v) in gone else f for v, f in whole.items()}
    fresh = {v: new[rule.rel(v)] if rule.rel(v) in new else old[v].limit(0) for v in rule.vars}
    fresh = {v: f.select(*old[v].columns) for v, f in fresh.items()}
    parts = []
    if form == "composite":
        for choice in composites(rule):
            if all(rule.rel(v) in new for v, c in zip(rule.vars, choice, strict=True) if c):
                parts.append(query(rule, base, {v: fresh[v] if c else old[v] for v, c in zip(rule.vars, choice, strict=True)}))
    else:
        for i, v in enumerate(rule.vars):
            if rule.rel(v) not in new:
                continue
            if form != "seeded":
                parts.append(query(rule, base, {w: old[w] if j < i else fresh[w] if j == i else old[w].unionByName(fresh[w]) for j, w in enumerate(rule.vars)}))
                continue
            # deleted tuples are told by a mark, as an inserted one may have the id of a deleted one
            marked = {w: old[w].withColumn("_old", F.lit(True)) for w in rule.vars}
            added = {w: fresh[w].withColumn("_old", F.lit(False)) for w in rule.vars}
            has = lambda w: rule.rel(w) in new
            frames = {w: added[w] if j == i else marked[w].unionByName(added[w]) if j > i and has(w) else marked[w] for j, w in enumerate(rule.vars)}
            parts.append(_without(rule, frames, v, gone))
    return reduce(DataFrame.unionByName, parts) if parts else detection_query(rule, base).limit(0)


def _without(rule: Rule, frames: dict[str, DataFrame], first: str, gone: dict[str, DataFrame]) -> DataFrame:
    """Seeded query less results with an old tuple that is gone."""
    ids = {w: F.concat(F.when(F.col("_old"), F.lit("o")).otherwise(F.lit("n")), F.col(TID)) for w in rule.vars}
    out = seeded_query(rule, {w: f.withColumn(TID, ids[w]) for w, f in frames.items()}, first)
    for w in rule.vars:
        if w != first and rule.rel(w) in gone:
            left = gone[rule.rel(w)].select(F.concat(F.lit("o"), F.col(TID)).alias(f"_{w}")).distinct()
            out = out.join(left, F.col(w) == F.col(f"_{w}"), "left_anti")
    return out.select(*[F.substr(F.col(w), F.lit(2)).alias(w) for w in rule.vars])


class Update:
    """Insertions and deletions by relation, prepared like the database (with tuple ids)."""

    def __init__(self, db: Database, ins: dict[str, DataFrame], dels: dict[str, DataFrame]):
        self.db, self.ins, self.dels = db, ins, dels

    @property
    def kept(self) -> Database:
        return self.db.replaced(**{r: retained(self.db[r], d) for r, d in self.dels.items()})

    @property
    def after(self) -> Database:
        return self.kept.replaced(**{r: self.kept[r].unionByName(i.select(*self.db[r].columns)) for r, i in self.ins.items()})

    def stored(self) -> Update:
        """With the changes stored, as they come from a table of changes."""
        return Update(self.db, {r: stored(d) for r, d in self.ins.items()}, {r: stored(d) for r, d in self.dels.items()})

    def size(self) -> int:
        return sum(df.count() for part in (self.ins, self.dels) for df in part.values())


def delta_serial(rule: Rule, update: Update, form: str = "seeded", vio: DataFrame | None = None) -> tuple[DataFrame, DataFrame]:
    """New and removed violations. Both are counted over the retained tuples, so that choices don't overlap; with the
    violations of the old data in `vio`, removed ones are looked up there."""
    if vio is not None:
        minus = removed_from_store(vio, rule, update.dels)
    else:
        minus = contributed(rule, update.db, update.dels, form, gone=update.dels)
    return contributed(rule, update.db, update.ins, form, gone=update.dels), minus


def contributed_blocks(rules: list[Rule], base: Database, new: dict[str, DataFrame], n: int, skew: bool = True, shared_shuffle: bool = True, ranges: Ranges | None = None) -> tuple[dict[str, DataFrame], PlanReport]:
    """The same in signed blocks: cells by marks of old and new, one of them new. Marks are keys of the local joins."""
    frames, changed = {}, 0
    for rel in {a.rel for r in rules for a in r.atoms}:
        old = base[rel].withColumn("_mark", F.lit(0))
        frames[rel] = old.unionByName(new[rel].select(*base[rel].columns).withColumn("_mark", F.lit(1))) if rel in new else old
        changed += new[rel].count() if rel in new else 0
    return run_blocks(rules, base, frames, n, skew, shared_shuffle, cost_product, marks=True, changed=changed, ranges=ranges)


def delta_blocks(rules: list[Rule], update: Update, n: int = 8, skew: bool = True, shared_shuffle: bool = True, ranges: Ranges | None = None) -> tuple[dict[str, DataFrame], dict[str, DataFrame], PlanReport]:
    """New and removed violations by rule. Ranges are those of the old data, with open ends for what lies outside."""
    kept, ranges = update.kept, ranges or Ranges.of(rules, update.db)
    plus, one = contributed_blocks(rules, kept, update.ins, n, skew, shared_shuffle, ranges)
    minus, two = contributed_blocks(rules, kept, update.dels, n, skew, shared_shuffle, ranges)
    both = PlanReport(one.candidates + two.candidates, one.cells + two.cells, one.heavy + two.heavy, one.blocks + two.blocks, [a + b for a, b in zip(one.loads, two.loads, strict=True)], one.places + two.places)
    both.shipped = one.shipped.unionByName(two.shipped).groupBy("rel").agg(F.sum("tuples").alias("tuples"))
    return plus, minus, both


def maintain(vio: DataFrame, plus: DataFrame, minus: DataFrame) -> DataFrame:
    """Stored violations of a rule less the removed and with the new ones."""
    return vio.join(minus, vio.columns, "left_anti").unionByName(plus)


def removed_from_store(vio: DataFrame, rule: Rule, dels: dict[str, DataFrame]) -> DataFrame:
    """Stored violations that touch a deleted tuple; no rule is evaluated."""
    hit = None
    out = vio
    for v in rule.vars:
        if rule.rel(v) in dels:
            gone = dels[rule.rel(v)].select(F.col(TID).alias(f"_{v}")).distinct()
            out = out.join(gone, F.col(v) == F.col(f"_{v}"), "left")
            hit = F.col(f"_{v}").isNotNull() if hit is None else hit | F.col(f"_{v}").isNotNull()
    return vio.limit(0) if hit is None else out.where(hit).select(*vio.columns)


def affected(rule: Rule, update: Update) -> DataFrame:
    """(rel, tid) of old tuples that share an equality key with a changed one: what incremental detection has to read."""
    from ..rules import CmpAttr

    changed = {r: [df.select(*update.db[r].columns) for part in (update.ins, update.dels) if r in part for df in [part[r]]] for r in {a.rel for a in rule.atoms}}
    out = []
    for p in rule.body:
        if not (isinstance(p, CmpAttr) and p.op == "=" and p.v1 != p.v2):
            continue
        for (v, a), (w, b) in (((p.v1, p.a1), (p.v2, p.a2)), ((p.v2, p.a2), (p.v1, p.a1))):
            for df in changed[rule.rel(v)]:
                keys = df.select(F.col(a).alias(b)).distinct()
                out.append(update.db[rule.rel(w)].join(keys, b, "left_semi").select(F.lit(rule.rel(w)).alias("rel"), F.col(TID).alias("tid")))
    return reduce(DataFrame.unionByName, out).distinct() if out else None


class Detector:
    """Detection that goes on from update to update: the violations of all rules, the ranges that blocks are cut by, and the
    database as it is now are stored; an update reads these and what it changes."""

    def __init__(self, rules: list[Rule], db: Database, n: int = 8, how: Callable = detection_query, blocks: bool = False):
        self.rules, self.db, self.n, self.blocks = list(rules), db, n, blocks
        self.ranges = Ranges.of(self.rules, db)
        self.violations = {r.id: stored(how(r, db)) for r in self.rules}

    def changes(self, update: Update) -> tuple[dict[str, DataFrame], dict[str, DataFrame]]:
        """New and removed violations by rule, without taking the update over."""
        minus = {r.id: removed_from_store(self.violations[r.id], r, update.dels) for r in self.rules}
        if self.blocks:
            plus, _ = contributed_blocks(self.rules, update.kept, update.ins, self.n, ranges=self.ranges)
        else:
            plus = {r.id: contributed(r, update.db, update.ins, "seeded", gone=update.dels) for r in self.rules}
        return plus, minus

    def apply(self, ins: dict[str, DataFrame], dels: dict[str, DataFrame]) -> tuple[dict[str, DataFrame], dict[str, DataFrame]]:
        """Take an update over; new and removed violations, stored."""
        update = Update(self.db, ins, dels).stored()
        plus, minus = ({k: stored(v) for k, v in part.items()} for part in self.changes(update))
        self.violations = {r.id: stored(maintain(self.violations[r.id], plus[r.id], minus[r.id])) for r in self.rules}
        changed = {rel: stored(update.after[rel]) for rel in {*ins, *dels}}
        self.db = self.db.replaced(**changed)
        return plus, minus
