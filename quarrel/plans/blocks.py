"""Block-parallel detection: range cells for each rule, heavy cells split, balanced, and one shuffle for all rules.

The driver plans with numbers whose size hangs on the number of processors and rules only: ranges of attributes, sizes of
cells, the table of places (which tuples of a variable go to which processor). Tuples find their places by a broadcast
look-up and move once, to all processors that any rule needs them on: one exchange for each relation, whatever the number of
rules, stored in the shared folder with a partition for each processor. There they find their blocks again, and the blocks
are joined locally, without another exchange; only where nothing but orders link two tuples, blocks are dealt out once more
and sorted, so that not all pairs of a block are compared (`_in_order`), and tuples of one relation that no other tuple is in
both orders with are told by a sweep and stay where they are (`_swept`). Every violation lies in exactly one cell and sub-block, so results are united
without a distinct. Rules on single tuples are scans and send nothing.
"""

from __future__ import annotations

import heapq
import json
from collections.abc import Callable
from dataclasses import dataclass, field
from functools import reduce
from math import log2
from operator import and_

from pyspark import StorageLevel
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from ..functions.models import MODELS
from ..rules import CmpAttr, CmpConst, ModelPred, Rule, RuleSet
from ..sources.tables import TID, Database, numeric, shared_dir, stored
from .compile import condition, detection_query, long_form, name, variables

Range = tuple[object, object]


def iroot(x: int, m: int) -> int:
    """Integer part of the m-th root."""
    r = max(int(round(x ** (1 / m))), 1)
    while r**m > x:
        r -= 1
    while (r + 1) ** m <= x:
        r += 1
    return r


def compared(rule: Rule) -> list[tuple[str, str]]:
    """Occurrences that ranges can be made of: inequalities first, then equalities; by name among equals."""
    rank: dict[tuple[str, str], int] = {}
    for p in rule.conflict_condition:
        if not isinstance(p, ModelPred):
            for t in p.terms:
                rank[t] = min(rank.get(t, 9), 1 if p.op == "=" else 0)
    return sorted(rank, key=lambda t: (rank[t], t))


def classes(rule: Rule) -> list[list[tuple[str, str]]]:
    """Occurrences that are equal in every violation, together."""
    group = {t: {t} for t in compared(rule)}
    for p in rule.conflict_condition:
        if isinstance(p, CmpAttr) and p.op == "=":
            one, two = group[(p.v1, p.a1)], group[(p.v2, p.a2)]
            if one is not two:
                one |= two
                for t in two:
                    group[t] = one
    out: list[list[tuple[str, str]]] = []
    for t in compared(rule):
        if not any(t in g for g in out):
            out.append(sorted(group[t]))
    return out


def shares(rule: Rule, n: int, collapse_eq: bool = False) -> dict[tuple[str, str], int]:
    """Ranges for each occurrence; their product is n * n at most. With `collapse_eq`, equal attributes count once."""
    groups = classes(rule) if collapse_eq else [[t] for t in compared(rule)]
    if not groups:
        return {}
    k = iroot(n * n, len(groups))
    if k > 1:
        return {t: k for g in groups for t in g}
    twice = int(log2(n * n)) if n > 0 else 0
    return {t: 2 if i < twice else 1 for i, g in enumerate(groups) for t in g}


def focused(rule: Rule, n: int, stats: dict) -> dict[tuple[str, str], int]:
    """All ranges on one class of equal attributes that has one of every variable, the one with most values: then each tuple
    is in one cell. Empty if there is none."""
    every = [g for g in classes(rule) if {v for v, _ in g} == set(rule.vars)] if len(rule.vars) > 1 else []
    if not every:
        return {}
    values = lambda g: max((stats.get((rule.rel(v), a)) or (0, 0, 1))[2] or 0 for v, a in g)
    best = max(every, key=lambda g: (values(g), [t for t in reversed(g)]))
    return dict.fromkeys(best, n * n)


def fragment(x: Column, lo: float, hi: float, k: int, form: str = "even") -> Column:
    """Number of the range, 1 to k. `even`: k equal widths; `printed`: rounded down, which makes the first range twice as
    wide."""
    if k == 1 or hi == lo:
        return F.when(x.isNotNull(), F.lit(1))
    at = (x - F.lit(lo)) / F.lit(hi - lo) * F.lit(float(k))
    step = F.ceil(at) if form == "even" else F.floor(at)
    return F.when(x.isNotNull(), F.greatest(F.least(step, F.lit(k)), F.lit(1)).cast("int"))


def even_ranges(lo: float, hi: float, k: int) -> list[Range]:
    return [(lo + (hi - lo) * i / k, lo + (hi - lo) * (i + 1) / k) for i in range(k)]


def integer_ranges(lo: int, hi: int, k: int) -> list[Range]:
    """What the ranges of `even` hold where all values are whole: from one past the end of the last range."""
    ends = [lo + (hi - lo) * (i + 1) // k for i in range(k)]
    return [(lo if i == 0 else ends[i - 1] + 1, ends[i]) for i in range(k)]


def hash_fragment(x: Column, k: int) -> Column:
    return F.when(x.isNotNull(), F.pmod(F.xxhash64(x), F.lit(k)).cast("int") + 1)


#: Points of an attribute's distribution that ranges of equal depth are cut at, and bytes of a string that a point keeps.
POINTS, PREFIX = 256, 32


def string_splits(df: DataFrame, attr: str, k: int, sample: int = 1000) -> list[str]:
    """k - 1 split points of a string attribute, in byte order, from the distinct beginnings of least hash. They shape the
    ranges only: any points give the same violations."""
    start = F.substring(attr, 1, PREFIX).alias("s")
    got = df.where(F.col(attr).isNotNull()).select(start).distinct().orderBy(F.xxhash64("s"), "s").limit(sample).collect()
    values = sorted((r[0] for r in got), key=lambda s: s.encode())
    return cut_points(values, k)


def cut_points(values: list, k: int) -> list:
    """k - 1 points at most that cut sorted values into parts of even size."""
    return list(dict.fromkeys(values[len(values) * i // k] for i in range(1, k))) if values else []


def by_splits(x: Column, splits: list) -> Column:
    """Number of the range, from 1: one more than the points that are no greater."""
    if not splits:
        return F.when(x.isNotNull(), F.lit(1))
    return F.when(x.isNotNull(), F.size(F.filter(F.array(*[F.lit(s) for s in splits]), lambda s: s <= x)) + 1)


def by_halving(x: Column, splits: list[float], first: int = 1) -> Column:
    """As `by_splits` for numbers that aren't null, in few comparisons."""
    if not splits:
        return F.lit(first)
    i = len(splits) // 2
    return F.when(x < F.lit(splits[i]), by_halving(x, splits[:i], first)).otherwise(by_halving(x, splits[i + 1 :], first + i + 1))


def split_ranges(splits: list) -> list[Range]:
    """What the ranges between points hold (the upper end left out); strings as bytes, which no byte 255 begins."""
    if splits and isinstance(splits[0], str):
        ends = [b"", *(s.encode() for s in splits), b"\xff"]
    else:
        ends = [float("-inf"), *splits, float("inf")]
    return list(zip(ends, ends[1:]))


def compatible(op: str, a: Range | None, b: Range | None, strict: bool = True) -> bool:
    """Whether values of two ranges can satisfy a comparison; unknown ranges can."""
    if a is None or b is None:
        return True
    if op == "=":
        return a[0] <= b[1] and b[0] <= a[1]
    if op == "!=":
        return not strict or not (a[0] == a[1] == b[0] == b[1])
    if op in (">", ">="):
        op, a, b = {">": "<", ">=": "<="}[op], b, a
    return a[0] < b[1] if op == "<" and strict else a[0] <= b[1]


def build_cells(rule: Rule, ranges: dict[tuple[str, str], list[Range | None]], exact: bool = True, hashed: set = frozenset(), prune: Callable | None = None, aligned: dict | None = None) -> list[dict[tuple[str, str], int]]:
    """Cells (range number by occurrence) in which body and negated head can hold. Prefixes that can't be completed are
    dropped early. `prune` may reject cells by a classifier's own blocking; occurrences of one class in `aligned` are cut at
    the same values, so that equal ones have equal range numbers."""
    terms = list(ranges)
    checks = [(p, max(terms.index(t) for t in p.terms)) for p in rule.conflict_condition if not isinstance(p, ModelPred) and all(t in ranges for t in p.terms)]

    def fits(p, cell) -> bool:
        if isinstance(p, CmpConst):
            own = ranges[(p.var, p.attr)][cell[(p.var, p.attr)] - 1]
            const = p.const.encode() if isinstance(p.const, str) and own and isinstance(own[0], bytes) else p.const
            try:
                return compatible(p.op, own, (const, const), exact)
            except TypeError:
                return True
        one, two = (p.v1, p.a1), (p.v2, p.a2)
        if p.op == "=" and aligned and aligned[one] == aligned[two]:
            return cell[one] == cell[two]
        if one in hashed or two in hashed:
            alike = one in hashed and two in hashed and len(ranges[one]) == len(ranges[two])
            return p.op != "=" or not alike or cell[one] == cell[two]
        return compatible(p.op, ranges[one][cell[one] - 1], ranges[two][cell[two] - 1], exact)

    out: list[dict] = []

    def grow(i: int, cell: dict) -> None:
        if i == len(terms):
            if prune is None or prune(cell):
                out.append(dict(cell))
            return
        alike = next((t for t in terms[:i] if aligned and aligned[t] == aligned[terms[i]]), None)
        for f in range(1, len(ranges[terms[i]]) + 1) if alike is None else (cell[alike],):
            cell[terms[i]] = f
            if all(fits(p, cell) for p, last in checks if last == i):
                grow(i + 1, cell)
        del cell[terms[i]]

    grow(0, {})
    return out


def is_heavy(sizes: list[int], total: int, n: int, atoms: int) -> bool:
    product = 1
    for s in sizes:
        product *= s
    return product * n**atoms > total**atoms


def is_heavy_signed(sizes: list[int], changed: int, total: int, n: int, atoms: int) -> bool:
    """For blocks of updates; rules on one tuple are scans and never heavy."""
    if atoms < 2:
        return False
    product = 1
    for s in sizes:
        product *= s
    return product * n ** (atoms - 2) > changed**2 * total ** (atoms - 2)


def benchmark_size(sizes: list[int], n: int) -> float:
    product = 1
    for s in sizes:
        product *= s
    return max((product / (n * n)) ** (1 / len(sizes)), 1.0)


def dividable(sizes: list[int], n: int, most: int = 5) -> tuple[list[int], float]:
    """Which sizes are divided (their places), and the size that parts are measured by: as many of the largest as all
    exceed it."""
    order = sorted(range(len(sizes)), key=lambda i: (-sizes[i], i))
    for r in range(min(most, len(sizes)), 0, -1):
        bm = benchmark_size([sizes[i] for i in order[:r]], n)
        if sizes[order[r - 1]] / bm > 1:
            return order[:r], bm
    return [], 1.0


def division(size: int, bm: float) -> tuple[int, float]:
    """Parts, and by which share of the benchmark a part may exceed it."""
    div = max(int(size / bm + 1e-9), 1)
    return div, 0.0 if abs(size - div * bm) < 1e-6 * bm else 1 / div


def split_heavy(sizes: dict[str, int], n: int) -> dict[str, int]:
    """Parts of each variable's tuples in a heavy block."""
    names = list(sizes)
    chosen, bm = dividable([sizes[v] for v in names], n)
    return {v: division(sizes[v], bm)[0] if i in chosen else 1 for i, v in enumerate(names)}


def assign_even(blocks: int, n: int) -> list[int]:
    return [i % n for i in range(blocks)]


def assign_makespan(loads: list[float], n: int, order: str = "given", wish: list[int | None] | None = None) -> list[int]:
    """Each block to the processor with the least load so far (`lpt`: the largest blocks first), or to the one that it
    wishes for, as long as no load exceeds the mean and one largest block: the bound that the greedy choice keeps as well."""
    heap, held, out = [(0.0, p) for p in range(n)], [0.0] * n, [0] * len(loads)
    bound = sum(loads) / n + max(loads, default=0.0)
    for i in sorted(range(len(loads)), key=lambda i: (-loads[i], i)) if order == "lpt" else range(len(loads)):
        p = wish[i] if wish else None
        if p is None or held[p] + loads[i] > bound:
            while heap[0][0] != held[heap[0][1]]:  # entries that a wish has outdated
                heapq.heappop(heap)
            p = heap[0][1]
        held[p] += loads[i]
        out[i] = p
        heapq.heappush(heap, (held[p], p))
    return out


def cost_product(sizes: dict[str, int], ndv: dict | None = None) -> float:
    out = 1.0
    for s in sizes.values():
        out *= s
    return out


def cost_join(sizes: dict[str, int], ndv: dict[str, float] | None = None) -> float:
    """Estimated rows of equality joins: the product over the distinct keys."""
    out = cost_product(sizes)
    for d in (ndv or {}).values():
        out /= max(d, 1.0)
    return max(out, sum(sizes.values()))


@dataclass
class PlanReport:
    candidates: int = 0
    cells: int = 0
    heavy: int = 0
    blocks: int = 0
    loads: list[float] = field(default_factory=list)
    places: int = 0
    exchanges: int = 0
    #: (rel, tuples) as they were sent
    shipped: DataFrame | None = None
    places_by_role: dict = field(default_factory=dict)
    #: the local joins, before their results were stored
    plans: dict[str, DataFrame] = field(default_factory=dict)

    @property
    def balance(self) -> float:
        """Largest over mean load."""
        mean = sum(self.loads) / len(self.loads) if self.loads else 0
        return max(self.loads) / mean if mean else 1.0


def attr_stats(db: Database, wanted: dict[str, set[str]]) -> dict[tuple[str, str], tuple]:
    """(min, max, distinct values) of attributes on their number line: one scan for each relation."""
    parts, names = [], {}
    for rel, attrs in wanted.items():
        kinds = {a: k for a, k in db.types[rel].items() if a in attrs}
        line = sorted(a for a, k in kinds.items() if not k.startswith(("string", "boolean", "array", "struct", "map", "binary")))
        if not line:
            continue
        names[rel] = line
        each = F.array(*[F.struct(*[f(numeric(a, kinds[a])).cast("double").alias(c) for f, c in ((F.min, "lo"), (F.max, "hi"), (distinct_values, "n"))]) for a in line])
        parts.append(db[rel].agg(each.alias("s")).select(F.lit(rel).alias("rel"), "s"))
    rows = reduce(DataFrame.unionByName, parts).collect() if parts else []
    return {(r.rel, a): (s.lo, s.hi, s.n) for r in rows for a, s in zip(names[r.rel], r.s, strict=True)}


def distinct_values(x: Column) -> Column:
    return F.approx_count_distinct(x, 0.2)


def measures(rule: Rule) -> dict[ModelPred, tuple[tuple[str, str], tuple[str, str]]]:
    """Classifiers of a rule that a number of each side bounds, with an occurrence for that number on either side."""
    found = [p for p in rule.conflict_condition if isinstance(p, ModelPred) and p.positive and p.v1 != p.v2 and MODELS[p.model].measured]
    return {p: ((p.v1, f"{p.model}({p.attrs1[0]})"), (p.v2, f"{p.model}({p.attrs2[0]})")) for p in found}


def ordered_strings(rule: Rule, db: Database) -> set[tuple[str, str]]:
    """(relation, attribute) of strings that an inequality compares: ranges by order let cells be ruled out, hashes don't."""
    of = {t: g for g in map(tuple, classes(rule)) for t in g}
    asked = [t for p in rule.conflict_condition if not isinstance(p, ModelPred) and p.op in ("<", "<=", ">", ">=") for t in p.terms]
    return {(rule.rel(v), a) for t in asked for v, a in of[t] if db.types[rule.rel(v)][a].startswith("string")}


class Planned:
    """Ranges of one rule on a database: columns that give the range numbers, bounds, and the table of places."""

    def __init__(self, rule: Rule, db: Database, n: int, stats: dict, marks: bool = False, collapse_eq: bool = True, focus: bool = True, points: dict | None = None):
        self.rule, self.db, self.marks = rule, db, marks
        #: by variable, the column that tells which tuples can take part, where an order has been swept (`_reaching`)
        self.reach: dict[str, str] = {}
        points = points or {}
        self.measured = {p: terms for p, terms in measures(rule).items() if all(points.get((rule.rel(v), m)) for v, m in terms)}
        if self.measured:
            telling = {t for p in rule.conflict_condition if not isinstance(p, ModelPred) and p.op != "!=" for t in p.terms}
            cut = [g for g in classes(rule) if telling & set(g)]  # what only differs rules no cell out
            k = iroot(n * n, len(cut) + 2 * len(self.measured))
            self.share = {t: k for g in cut for t in g} | {t: k for terms in self.measured.values() for t in terms}
        else:
            self.share = (focused(rule, n, stats) if focus else {}) or shares(rule, n, collapse_eq)
        #: a classifier whose keys say which tuples of a block can match at all, and the column that holds them
        by_keys = (p for p in self.measured if len(rule.vars) == 2 and rule.rel(p.v1) == rule.rel(p.v2) and p.attrs1 == p.attrs2 and {p.v1, p.v2} == set(rule.vars) and MODELS[p.model].keyed)
        self.keyed: tuple[ModelPred, str] | None = next(((p, f"_keys_{rule.id}") for p in by_keys), None)
        self.groups = groups = {t: i for i, g in enumerate(classes(rule)) for t in g}
        for i, (p, terms) in enumerate(self.measured.items()):
            groups |= dict.fromkeys(terms, len(classes(rule)) + i)
        lines: dict[int, tuple[float, float]] = {}
        for t in self.share:
            s = stats.get((rule.rel(t[0]), t[1]))
            if s and s[0] is not None:
                lo, hi = lines.get(groups[t], (s[0], s[1]))
                lines[groups[t]] = (min(lo, s[0]), max(hi, s[1]))
        self.columns: dict[tuple[str, str], Column] = {}
        self.ranges: dict[tuple[str, str], list] = {}
        self.hashed: set = set()
        # doubles tell whole numbers apart up to 2 ** 53; beyond, equal positions prove nothing
        self.exact = all(abs(x) < 2**53 for t in self.share for s in [stats.get((rule.rel(t[0]), t[1]))] if s and s[0] is not None and not db.types[rule.rel(t[0])][t[1]].startswith(("timestamp", "decimal")) for x in s[:2])
        cuts: dict[int, list] = {}  # points of all members of a class, so that equal values are in ranges of one number
        for i in {groups[t] for t in self.share}:
            own = [points.get((rule.rel(v), a)) for v, a in self.share if groups[(v, a)] == i]
            if all(own):
                cuts[i] = cut_points(sorted((x for o in own for x in o), key=lambda x: x.encode() if isinstance(x, str) else x), min(self.share[t] for t in self.share if groups[t] == i))
        by_measure = {t: MODELS[p.model].measure(F.col(name(t[0], attrs[0]))) for p, terms in self.measured.items() for t, attrs in zip(terms, (p.attrs1, p.attrs2), strict=True)}
        for t, k in self.share.items():
            v, a = t
            if groups[t] in cuts:
                x = by_measure.get(t)
                if x is None:
                    kind = db.types[rule.rel(v)][a]
                    x = F.col(name(v, a)) if kind.startswith("string") else numeric(name(v, a), kind).cast("double")
                self.columns[t], self.ranges[t] = by_splits(x, cuts[groups[t]]), split_ranges(cuts[groups[t]])
                continue
            kind = db.types[rule.rel(v)][a]
            own = stats.get((rule.rel(v), a))
            if own and own[0] is not None and not any(x != x or abs(x) == float("inf") for x in own[:2]):
                lo, hi = lines[groups[t]]
                x = numeric(name(v, a), kind)
                self.columns[t] = fragment(x, lo, hi, k)
                # ends are opened a little: rounding of a bound must not cost a cell, nor values past the known extremes
                slack = 1e-9 * max(abs(lo), abs(hi), 1.0)
                inner = even_ranges(lo, hi, k) if hi > lo else [(lo, hi)] * k
                self.ranges[t] = [(float("-inf") if i == 0 else r[0] - slack, float("inf") if i == k - 1 else r[1] + slack) for i, r in enumerate(inner)]
                if hi == lo:
                    self.ranges[t] = [(float("-inf"), float("inf"))]
            else:
                self.columns[t] = hash_fragment(F.col(name(v, a)), k)
                self.ranges[t] = [None] * k
                self.hashed.add(t)
        # hashes of one class agree only if all members are hashed alike
        for i in {groups[t] for t in self.hashed}:
            for t in [t for t in self.share if groups[t] == i and t not in self.hashed]:
                self.columns[t], self.ranges[t] = hash_fragment(F.col(name(*t)), self.share[t]), [None] * self.share[t]
                self.hashed.add(t)

    def columns_of(self, var: str) -> list[tuple[str, int]]:
        return [(t[1], k) for t, k in self.share.items() if t[0] == var]

    def vector(self, var: str) -> Column:
        """Range numbers of a variable's attributes as digits of one number; null where a compared attribute is null."""
        out = F.lit(0).cast("long")
        for t, k in self.share.items():
            if t[0] == var:
                out = out * F.lit(k + 1) + self.columns[t]
        return out * 2 + F.col(f"{var}__mark") if self.marks else out

    def _number(self, cell: dict, var: str) -> int:
        out = 0
        for t, k in self.share.items():
            if t[0] == var:
                out = out * (k + 1) + cell[t]
        return out

    def cells(self) -> list[dict[str, int]]:
        """Valid cells as a vector by variable."""
        aligned = {t: (g, t) if any(t in terms for terms in self.measured.values()) else g for t, g in self.groups.items()}
        plain = build_cells(self.rule, self.ranges, self.exact, self.hashed, self._complies if self.measured else None, aligned)
        out = [{v: self._number(c, v) for v in self.rule.vars} for c in plain]
        if not self.marks:
            return out
        signed = []
        for bits in range(1, 1 << len(self.rule.vars)):
            for c in out:
                signed.append({v: c[v] * 2 + (bits >> i & 1) for i, v in enumerate(self.rule.vars)})
        return signed

    def _complies(self, cell: dict) -> bool:
        """Whether texts or vectors of a cell's ranges can match at all, by the blocking of each classifier."""
        return all(MODELS[p.model].near(p.threshold, *(self.ranges[t][cell[t] - 1] for t in terms)) for p, terms in self.measured.items())

    def key_values(self, stats: dict) -> dict[str, float]:
        """Distinct values inside a cell of each equality between two variables, for the cost of joins."""
        out = {}
        for p in self.rule.conflict_condition:
            if isinstance(p, CmpAttr) and p.op == "=" and p.v1 != p.v2:
                known = [s[2] / self.share.get(t, 1) for t in p.terms if (s := stats.get((self.rule.rel(t[0]), t[1]))) and s[2]]
                if known:
                    out[f"{p.v1}.{p.a1}={p.v2}.{p.a2}"] = max(known)
        return out

    @property
    def candidates(self) -> int:
        """Cells before any is ruled out; where all ranges are of one class of equal attributes, these count once."""
        if not self.measured and len({self.groups[t] for t in self.share}) == 1:
            return max(self.share.values())
        out = 1
        for k in self.share.values():
            out *= k
        return out


def _role_side(p: Planned, var: str, df: DataFrame) -> list[Column]:
    attrs = sorted({a for v, a in p.rule.occurrences if v == var})
    return [F.col(a).alias(name(var, a)) for a in attrs]


def _own_filter(rule: Rule, var: str) -> Column | None:
    own = [condition(q) for q in rule.conflict_condition if variables(q) == {var} and not isinstance(q, ModelPred)]
    return reduce(and_, own) if own else None


def _vectors(p: Planned, var: str, df: DataFrame, keep: list[str]) -> DataFrame:
    """Rows of a variable with their vector, in columns of their own names."""
    marks = [F.col("_mark").alias(f"{var}__mark")] if p.marks else []
    df = df.where(F.col(p.reach[var])) if var in p.reach else df
    out = df.select(*keep, F.col(TID).alias(var), *_role_side(p, var, df), *marks)
    own = _own_filter(p.rule, var)
    out = out.where(own) if own is not None else out
    return out.withColumn("_vec", p.vector(var)).where(F.col("_vec").isNotNull())


def _named_for(planned: list[Planned], roles: list[tuple[int, str]], df: DataFrame) -> DataFrame:
    """The relation with its columns once more under the names of each role."""
    own: dict[str, Column] = {}
    for i, v in roles:
        own |= {name(v, a): F.col(a) for u, a in planned[i].rule.occurrences if u == v} | {v: F.col(TID)}
        if planned[i].marks:
            own[f"{v}__mark"] = F.col("_mark")
    return df.withColumns(own)


def _role_vector(p: Planned, v: str) -> Column:
    """The vector of a tuple in a role; null if it can't take part."""
    own = [c for c in (_own_filter(p.rule, v), F.col(p.reach[v]) if v in p.reach else None) if c is not None]
    return F.when(reduce(and_, own), p.vector(v)) if own else p.vector(v)


def block_sizes(planned: list[Planned], frames: dict[str, DataFrame]) -> tuple[dict[tuple[int, str], dict[int, int]], int]:
    """Tuples by rule, variable and vector, and tuples of all relations: one scan of each relation for all rules. What comes
    to the driver hangs on shares, not on rows."""
    roles = [(i, v) for i, p in enumerate(planned) for v in p.rule.vars]
    parts = []
    for rel, df in frames.items():
        own = [(k, i, v) for k, (i, v) in enumerate(roles) if planned[i].rule.rel(v) == rel]
        codes = [_role_vector(planned[i], v) + F.lit(k << 44) for k, i, v in own]
        rows = _named_for(planned, [(i, v) for _, i, v in own], df).select(F.explode(F.array(F.lit(-1).cast("long"), *codes)).alias("code")).where("code is not null")
        parts.append(rows.groupBy("code").agg(F.count(F.lit(1)).alias("n")))
    out: dict[tuple[int, str], dict[int, int]] = {role: {} for role in roles}
    total = 0
    for r in reduce(DataFrame.unionByName, parts).collect():
        if r.code < 0:
            total += r.n
        else:
            out[roles[r.code >> 44]][r.code & ((1 << 44) - 1)] = r.n
    return out, total


def plan_places(planned: list[Planned], sizes: dict, total: int, n: int, skew: bool = True, cost: Callable = cost_product, changed: int | None = None, stats: dict | None = None, deal: str = "makespan") -> tuple[list[tuple], PlanReport]:
    """Rows (role, vector, parts, part, block, processor) and what the plan costs."""
    rows, report, block = [], PlanReport(loads=[0.0] * n), 0
    home: dict[tuple, int] = {}  # where the tuples of a cell went for another rule
    for i, p in enumerate(planned):
        blocks: list[tuple[dict, dict, dict]] = []
        report.candidates += p.candidates
        for cell in p.cells():
            report.cells += 1
            own = {v: sizes[(i, v)].get(cell[v], 0) for v in p.rule.vars}
            if not all(own.values()):
                continue  # nothing to join
            atoms = len(p.rule.vars)
            heavy = is_heavy(list(own.values()), total, n, atoms) if changed is None else is_heavy_signed(list(own.values()), changed, total, n, atoms)
            parts = split_heavy(own, n) if skew and heavy else dict.fromkeys(own, 1)
            report.heavy += heavy
            places = [{}]
            for v in p.rule.vars:
                places = [{**x, v: k} for x in places for k in range(parts[v])]
            blocks += [(cell, parts, x) for x in places]
        keys = p.key_values(stats or {})
        loads = [cost({v: sizes[(i, v)][c[v]] / d[v] for v in p.rule.vars}, keys) for c, d, _ in blocks]
        same = [tuple(sorted({(p.rule.rel(v), str(p.columns_of(v)), c[v], d[v], x[v]) for v in p.rule.vars})) for c, d, x in blocks]
        wish = [next((home[k] for k in key if k in home), None) for key in same]
        for (cell, parts, at), load, proc, key in zip(blocks, loads, assign_even(len(loads), n) if deal == "even" else assign_makespan(loads, n, wish=wish), same, strict=True):
            report.loads[proc] += load
            home |= {k: proc for k in key if k not in home}
            rows += [(f"{i}.{v}", cell[v], parts[v], at[v], block, proc) for v in p.rule.vars]
            block += 1
    report.blocks, report.places = block, len(rows)
    return rows, report


#: Vectors of a role up to which places are looked up in an array that the plan holds; above, they are broadcast and joined.
LISTED = 1 << 14


class Places:
    """Where the tuples of each role go: by vector, the blocks and processors. What the driver holds hangs on processors
    (n * n cells at most, times the parts of heavy ones), not on rows."""

    ITEM = "parts int, part int, block int, proc int"

    def __init__(self, spark, rows: list[tuple]):
        self.spark, self.by_role = spark, {}
        for role, vec, *item in rows:
            self.by_role.setdefault(role, {}).setdefault(vec, []).append(item)
        self.arrays: dict[str, Column | None] = {}
        self.ones: dict[str, tuple[Column, Column] | None] = {}

    def _array(self, role: str) -> Column | None:
        if role not in self.arrays:
            own = self.by_role.get(role, {})
            top = max(own, default=-1)
            listed = [[dict(zip(("parts", "part", "block", "proc"), x, strict=True)) for x in own.get(v, [])] for v in range(top + 1)] if top < LISTED else None
            # a literal, once the plan is optimised
            self.arrays[role] = None if listed is None else F.from_json(F.lit(json.dumps(listed)), f"array<array<struct<{', '.join(c.replace(' ', ':') for c in self.ITEM.split(', '))}>>>")
        return self.arrays[role]

    def single(self, role: str) -> tuple[Column, Column] | None:
        """Processor and block by vector, where each vector has one place only."""
        own = self.by_role.get(role, {})
        if role not in self.ones:
            plain = max(own, default=-1) < LISTED and all(len(items) == 1 and items[0][0] == 1 for items in own.values())
            lists = [[own[v][0][at] if v in own else None for v in range(max(own, default=-1) + 1)] for at in (3, 2)] if plain else None
            self.ones[role] = lists and tuple(F.from_json(F.lit(json.dumps(x)), "array<int>") for x in lists)
        return self.ones[role]

    def look_up(self, df: DataFrame, role: str, vec: Column, into: str) -> DataFrame:
        """Add the places of a row's vector: an array, null if it has none."""
        known = self._array(role)
        if known is not None:
            return df.withColumn(into, F.get(known, vec.cast("int")))
        rows = [(v, [tuple(x) for x in items]) for v, items in self.by_role[role].items()]
        table = self.spark.createDataFrame(rows, f"_vec_{into} long, {into} array<struct<{', '.join(c.replace(' ', ':') for c in self.ITEM.split(', '))}>>")
        return df.join(F.broadcast(table), vec == F.col(f"_vec_{into}"), "left").drop(f"_vec_{into}")


def _part_of(var: str, parts: Column) -> Column:
    """Part of a heavy block that a tuple belongs to: a function of the tuple, so a lost task finds the same."""
    return F.pmod(F.xxhash64(F.lit(var), F.col(var)), parts.cast("long")).cast("int")


def _mine(var: str, proc: str | None = None) -> Callable[[Column], Column]:
    """Whether a place is for the part that this tuple belongs to, on the processor in column `proc`."""
    def fits(place: Column) -> Column:
        own = _part_of(var, place["parts"]) == place["part"]
        return own if proc is None else (place["proc"] == F.col(proc)) & own

    return fits


def _routed(planned: list[Planned], roles: list[tuple[int, str]], df: DataFrame, places: Places, n: int) -> DataFrame:
    """A relation's tuples, once for each processor that one of the roles needs them on; partition p is processor p."""
    attrs = sorted({a for i, v in roles for u, a in planned[i].rule.occurrences if u == v})
    attrs += sorted({planned[i].keyed[1] for i, _ in roles if planned[i].keyed})
    attrs += [planned[i].reach[v] for i, v in roles if v in planned[i].reach]
    rows = df.select(TID, *attrs, *(["_mark"] if planned[roles[0][0]].marks else []))
    wide, procs, ones = _named_for(planned, roles, rows), [], []
    for k, (i, v) in enumerate(roles):
        if one := places.single(f"{i}.{v}"):
            ones.append(F.get(one[0], _role_vector(planned[i], v).cast("int")))
            continue
        wide = places.look_up(wide, f"{i}.{v}", _role_vector(planned[i], v), f"_at{k}")
        mine = F.transform(F.filter(F.col(f"_at{k}"), _mine(v)), lambda x: x["proc"])
        procs.append(F.coalesce(mine, F.array().cast("array<int>")))
    if ones:
        procs.append(F.array_compact(F.array(*ones)))
    every = F.array_distinct(F.flatten(F.array(*procs)) if len(procs) > 1 else procs[0])
    out = wide.select(*rows.columns, F.explode(every).alias("_proc")) if len(procs) > 1 or len(ones) != 1 else wide.select(*rows.columns, ones[0].alias("_proc")).where("_proc is not null")
    return out.repartitionById(n, "_proc")


def _blocks_of(places: Places, role: str, v: str, rows: DataFrame) -> DataFrame:
    """Rows once for each block of their processor that they are in."""
    rows = places.look_up(rows, role, F.col("_vec"), "_at")
    here = F.transform(F.filter("_at", _mine(v, f"_proc_{v}")), lambda x: x["block"])
    return rows.withColumn(f"_block_{v}", F.explode(here)).drop("_vec", "_at")


#: Rows of a block that are compared pair by pair where orders link them.
GROUP = 256
#: Tuples of a list, each of which is in violation with the first ones of another list.
LISTED_TOGETHER = 8192
#: Tuples of lists that are told apart at a time.
TOLD_TOGETHER = 512
#: Types that orders are joined by if both sides have one of them; of others, both sides must have the same.
LINE = {"tinyint", "smallint", "int", "bigint", "double"}


def order_links(rule: Rule, db: Database) -> list[tuple[str, str, str, bool]]:
    """The first two orders (attribute of the first variable, of the second, direction, strict) that link two variables where
    no equality does: the first tuple comes before the second one in both directions."""
    if len(rule.vars) != 2:
        return []
    first, second = rule.vars
    links = [q for q in rule.conflict_condition if isinstance(q, CmpAttr) and q.v1 != q.v2]
    if any(q.op == "=" for q in links):
        return []
    out = []
    for q in links:
        if q.op == "!=":
            continue
        op, a, b = (q.op, q.a1, q.a2) if q.v1 == first else (q.op.translate(str.maketrans("<>", "><")), q.a2, q.a1)
        kinds = {db.types[rule.rel(first)][a], db.types[rule.rel(second)][b]}
        if len(kinds) == 1 or kinds <= LINE:
            out.append((a, b, "asc" if op[0] == "<" else "desc", len(op) == 1))
    return out[:2] if len(out) > 1 else []


#: Types that have a number line (`_line`) which an order can be cut on.
SWEPT = ("tinyint", "smallint", "int", "bigint", "float", "double", "decimal", "date", "timestamp")


def swept_links(rule: Rule, db: Database, stats: dict) -> list[tuple[str, str, str, bool]]:
    """The two orders of `order_links`, first the one that a sweep follows: of one attribute of one relation, the one with
    most values. Empty if there is none."""
    links = order_links(rule, db)
    if not links or len({a.rel for a in rule.atoms}) > 1:
        return []
    rel = rule.atoms[0].rel
    usable = [k for k, link in enumerate(links) if link[0] == link[1] and db.types[rel][link[0]].startswith(SWEPT)]
    if not usable:
        return []
    best = max(usable, key=lambda k: ((stats.get((rel, links[k][0])) or (0, 0, 0))[2] or 0, -k))
    return [links[best], links[1 - best]]


def _line(x: Column, kind: str) -> Column:
    """Position on a line of doubles that no order contradicts. Without a time zone there are no hours that a zone skips."""
    if kind == "timestamp_ntz":
        return (F.unix_date(x.cast("date")) * F.lit(86400.0) + F.hour(x) * 3600 + F.minute(x) * 60 + F.second(x)).cast("double")
    return numeric(x, kind)


def _reaching(p: Planned, k: int, df: DataFrame, stats: dict) -> DataFrame:
    """The relation of a rule that only orders link, with a column for each variable: whether a tuple of the other variable is in
    both orders with this one. What isn't is in no violation and needs no place.

    The order is cut into parts, whose extremes are summed up first, so the sweep is distributed."""
    links, (first, second) = swept_links(p.rule, p.db, stats), p.rule.vars
    if not links:
        return df
    (x, _, way_x, _), (ya, yb, way_y, strict_y) = links
    at = _line(F.col(x), p.db.types[p.rule.rel(first)][x])
    m = min(POINTS, 4 * max(1, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))))
    got = df.agg(F.percentile_approx(at, [i / m for i in range(1, m)] or [0.5])).first()[0] or []
    cuts = sorted({c for c in got if c == c})
    part = F.when(F.col("_at").isNull(), (F.pmod(F.xxhash64(TID), F.lit(len(cuts) + 1)) + 1).cast("int")).otherwise(by_halving(F.col("_at"), cuts))

    def value(v: str, a: str) -> Column:
        own = [c for c in (_own_filter(p.rule, v),) if c is not None]
        return F.when(reduce(and_, [F.col(x).isNotNull(), *own]), F.col(a))

    rows = _named_for([p], [(0, first), (0, second)], df).withColumn("_at", at).select(*df.columns, part.alias("_part"), value(first, ya).alias("_ya"), value(second, yb).alias("_yb"))
    early, late, nearest, farthest = (F.min, F.max, F.least, F.greatest) if way_y == "asc" else (F.max, F.min, F.greatest, F.least)
    along, back = (F.col(x).asc(), F.col(x).desc()) if way_x == "asc" else (F.col(x).desc(), F.col(x).asc())
    every = Window.orderBy(F.col("_part").asc() if way_x == "asc" else F.col("_part").desc())
    parts = rows.groupBy("_part").agg(early("_ya").alias("_a"), late("_yb").alias("_b"))
    parts = parts.select("_part", early("_a").over(every.rowsBetween(Window.unboundedPreceding, -1)).alias("_ahead"), late("_b").over(every.rowsBetween(1, Window.unboundedFollowing)).alias("_behind"))
    so_far = lambda f, c, order: f(c).over(Window.partitionBy("_part").orderBy(order).rangeBetween(Window.unboundedPreceding, 0))
    rows = rows.withColumns({"_before": so_far(early, "_ya", along), "_after": so_far(late, "_yb", back)}).join(F.broadcast(parts), "_part")
    sign = ("<" if way_y == "asc" else ">") + ("" if strict_y else "=")
    rows = rows.withColumns({"_before": nearest("_before", "_ahead"), "_after": farthest("_after", "_behind")})
    p.reach = {v: f"_reach{k}_{v}" for v in p.rule.vars}
    told = [F.coalesce(F.expr(e), F.lit(False)).alias(p.reach[v]) for v, e in ((first, f"_ya {sign} _after"), (second, f"_before {sign} _yb"))]
    return rows.select(*df.columns, *told)


def _swept(planned: list[Planned], frames: dict[str, DataFrame], stats: dict, held: list[DataFrame]) -> dict[str, DataFrame]:
    """The relations, with what sweeps tell of their tuples."""
    out = dict(frames)
    for rel, df in frames.items():
        own = [(k, p) for k, p in enumerate(planned) if p.rule.atoms[0].rel == rel and swept_links(p.rule, p.db, stats)]
        if not own:
            continue
        attrs = sorted({a for p in planned for v, a in p.rule.occurrences if p.rule.rel(v) == rel})
        df = df.select(TID, *attrs, *(["_mark"] if planned[0].marks else []))
        with _Settings(df.sparkSession, spark__sql__adaptive__enabled="false"):
            for k, p in own:
                df = _reaching(p, k, df, stats)
            out[rel] = df.persist(StorageLevel.MEMORY_AND_DISK)
        held.append(out[rel])
    return out


def _in_order(a: DataFrame, b: DataFrame, first: str, second: str, links: list[tuple[str, str, str, bool]], held: list[DataFrame], lists: bool = False) -> tuple[DataFrame, DataFrame, list[Column], DataFrame | None]:
    """Both sides of the blocks (_proc, _block), with keys by which each pair that is in both orders meets once, and few others do.

    Tuples that no tuple of the other side follows (or goes before) in both orders are left out first. The rest gets a group
    of about GROUP neighbours in each order; a value that has more tuples is a group of its own. Of two groups one is the
    earlier if, at the highest bit that tells their numbers apart, it has a zero: tuples meet by that bit and the bits above,
    in both orders at once. Those of one group meet by the group. So the work hangs on the tuples and on the pairs found.

    With `lists` (no other condition links the tuples) tuples that meet by the first order are returned apart, as pairs of lists
    (see `_listed`), which follow the second order; pairs of one group of the first order are left."""
    at = ["_proc", "_block"]
    own = [("_x", "_cx"), ("_y", "_cy")]
    side = lambda df, v, s: df.withColumns({"_s": F.lit(s), **{c: F.col(name(v, link[s])) for (c, _), link in zip(own, links, strict=True)}})
    rows = side(a, first, 0).unionByName(side(b, second, 1), allowMissingColumns=True).where("_x is not null and _y is not null")
    (_, _, way_x, strict_x), (_, _, way_y, strict_y) = links
    along, back = (F.col("_x").asc(), F.col("_x").desc()) if way_x == "asc" else (F.col("_x").desc(), F.col("_x").asc())
    early, late = (F.min, F.max) if way_y == "asc" else (F.max, F.min)
    before = early(F.when(F.col("_s") == 0, F.col("_y"))).over(Window.partitionBy(*at).orderBy(along).rangeBetween(Window.unboundedPreceding, 0))
    after = late(F.when(F.col("_s") == 1, F.col("_y"))).over(Window.partitionBy(*at).orderBy(back).rangeBetween(Window.unboundedPreceding, 0))
    sign = ("<" if way_y == "asc" else ">") + ("" if strict_y else "=")
    rows = rows.withColumn("_before", before).withColumn("_after", after).where(f"if(_s = 0, _y {sign} _after, _before {sign} _y)").drop("_before", "_after")
    for (c, group), (_, _, way, _) in list(zip(own, links, strict=True))[: 1 if lists else 2]:
        w = Window.partitionBy(*at).orderBy(F.col(c).asc() if way == "asc" else F.col(c).desc())
        many = F.count(F.lit(1)).over(Window.partitionBy(*at, c)) > GROUP
        rows = rows.withColumn(group, (F.rank().over(w) - 1).cast("long")).withColumn(group, F.floor(F.col(group) / GROUP) * 2 + many.cast("long"))
    rows = rows.withColumn("_bits", F.length(F.bin(2 * F.floor(F.count(F.lit(1)).over(Window.partitionBy(*at)) / GROUP) + 1)).cast("int"))
    with _Settings(rows.sparkSession, spark__sql__adaptive__enabled="false", spark__sql__requireAllClusterKeysForCoPartition="false"):
        rows = rows.persist(StorageLevel.MEMORY_AND_DISK)
    held.append(rows)

    def halves(group: str, strict: bool) -> str:
        apart = f"transform(filter(sequence(0, _bits - 1), l -> (shiftright({group}, l) & 1) = _s), l -> l * 4294967296L + shiftright({group}, l + 1))"
        return apart if strict else f"concat({apart}, if({group} % 2 = 1, array(-1 - {group}), array()))"

    key = "named_struct('kind', {}, 'k', {}, 'j', {})"
    # tuples that meet by the first order, left out where no tuple of the other side that they meet there is in the second one
    met = rows.withColumn("_kx", F.explode(F.expr(halves("_cx", strict_x))))
    ends = met.groupBy(*at, "_kx").agg(early(F.when(F.col("_s") == 0, F.col("_y"))).alias("_early"), late(F.when(F.col("_s") == 1, F.col("_y"))).alias("_late"))
    met = met.join(ends, [*at, "_kx"]).where(f"if(_s = 0, _y {sign} _late, _early {sign} _y)")
    one = lambda kind, group: f"if({group} % 2 = 0, array({key.format(kind, group, '0L')}), array())"
    if lists:
        keyed = rows.withColumn("_key", F.explode(F.expr(one(1, "_cx"))))
    else:
        both = f"transform({halves('_cy', strict_y)}, y -> {key.format(0, '_kx', 'y')})"
        near = rows.withColumn("_key", F.explode(F.expr(f"concat({one(1, '_cx')}, {one(2, '_cy')})")))
        keyed = met.withColumn("_key", F.explode(F.expr(both))).select(*near.columns).unionByName(near)

    def of(s: int, v: str, columns: list[str]) -> DataFrame:
        own = [c for c in columns if c not in at]
        key = [F.col(f"_key.{k}").alias(f"_{k}_{v}") for k in ("kind", "k", "j")]
        return keyed.where(F.col("_s") == s).select(*own, F.col("_proc").alias(f"_proc_{v}"), F.col("_block").alias(f"_block_{v}"), F.col("_cx").alias(f"_cx_{v}"), *key)

    x, y = of(0, first, a.columns), of(1, second, b.columns)
    same = [F.col(f"_{k}_{first}") == F.col(f"_{k}_{second}") for k in ("kind", "k", "j")]
    once = (F.col(f"_kind_{first}") != 2) | (F.col(f"_cx_{first}") != F.col(f"_cx_{second}")) | (F.col(f"_cx_{first}") % 2 == 1)
    return x, y, [*same, once], _listed(met, first, second, way_y, strict_y) if lists else None


def _listed(met: DataFrame, first: str, second: str, way: str, strict: bool) -> DataFrame:
    """Pairs of lists of tuples that meet by the first order, LISTED_TOGETHER tuples each at most, dealt out evenly. Both follow the second
    order from its end, so a tuple of the first list is in violation with the first ones of the second list: `_n` says how many.
    What a list holds is a function of the tuples, so a lost task finds the same."""
    key = ["_proc", "_block", "_kx"]
    n = int(met.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    rows = met.select(*key, "_s", "_y", F.coalesce(first, second).alias("_id"))
    back = F.col("_y").desc() if way == "asc" else F.col("_y").asc()
    w = Window.partitionBy(*key).orderBy(back, F.col("_s").asc() if strict else F.col("_s").desc(), "_id")
    # tuples of the second variable up to this place, and the place among those of one's own
    rows = rows.withColumn("_n", F.sum("_s").over(w.rowsBetween(Window.unboundedPreceding, 0))).withColumn("_at", F.when(F.col("_s") == 1, F.col("_n")).otherwise(F.row_number().over(w) - F.col("_n")) - 1)

    def of(s: int, v: str) -> DataFrame:
        part = F.floor(F.col("_at") / LISTED_TOGETHER).cast("int")
        got = rows.where(F.col("_s") == s).groupBy(*key, part.alias(f"_part_{v}")).agg(F.array_sort(F.collect_list(F.struct("_at", "_n", "_id"))).alias("_list"))
        return got.select(*key, f"_part_{v}", F.col("_list._id").alias(v), *([F.col("_list._n").alias("_n")] if s == 0 else []))

    ahead = F.col(f"_part_{second}").cast("long") * LISTED_TOGETHER
    met = of(0, first).join(of(1, second), key).where(F.element_at("_n", -1) > ahead).repartition(n, *key, f"_part_{first}", f"_part_{second}")
    return met.select(first, second, F.transform("_n", lambda x: F.greatest(F.lit(0), F.least(x - ahead, F.lit(LISTED_TOGETHER))).cast("int")).alias("_n"))


def _told_apart(pairs: DataFrame, lists: DataFrame) -> DataFrame:
    """Pairs, and a row for each pair that pairs of lists hold. Lists are cut into parts first. The coalesce (of no partitions) and the union keep
    the explosions out of one loop, which would hold all rows of a pair of lists at once."""
    first, second, n = lists.columns
    t = TOLD_TOGETHER
    starts = lambda v: F.explode(F.sequence(F.lit(1), F.size(v), F.lit(t)))
    parts = lists.withColumn("_i", starts(first)).withColumn("_j", starts(second))
    parts = parts.where(F.get(n, F.least(F.col("_i") + t - 1, F.size(n)) - 1) >= F.col("_j"))
    parts = parts.select(F.arrays_zip(F.slice(first, F.col("_i"), t).alias("v"), F.slice(n, F.col("_i"), t).alias("n")).alias(first), F.slice(second, F.col("_j"), t).alias(second), "_j").coalesce(1 << 20)
    each = parts.select(F.explode(first).alias("_one"), second, "_j").select(F.col("_one.v").alias(first), second, (F.col("_one.n") - F.col("_j") + 1).alias(n)).where(F.col(n) > 0)
    each = each.select(first, F.when(F.col(n) >= F.size(second), F.col(second)).otherwise(F.slice(second, 1, F.col(n))).alias(second))
    each = pairs.select(first, F.array(second).alias(second)).unionByName(each)
    return each.select(first, F.explode(second).alias(second))


def _units(p: Planned, i: int, routed: dict[str, DataFrame], places: Places, held: list[DataFrame]) -> tuple[DataFrame, DataFrame | None]:
    """Violations of one rule from the blocks that each processor holds, and those that are told by pairs of lists."""
    out, bound, todo = None, set(), [q for q in p.rule.conflict_condition if len(variables(q)) > 1 or isinstance(q, ModelPred)]
    first = p.rule.vars[0]
    links, sides, lists = order_links(p.rule, p.db), [], None
    for v in p.rule.vars:
        rows = _vectors(p, v, routed[p.rule.rel(v)], [F.col("_proc").alias(f"_proc_{v}"), *([F.col(p.keyed[1]).alias(f"_keys_{v}")] if p.keyed else [])])
        one = places.single(f"{i}.{v}")
        if one:
            at = F.col("_vec").cast("int")
            rows = rows.where(F.get(one[0], at) == F.col(f"_proc_{v}")).withColumn(f"_block_{v}", F.get(one[1], at)).drop("_vec")
        else:
            rows = _blocks_of(places, f"{i}.{v}", v, rows)
        if links:
            sides.append(rows.withColumnsRenamed({f"_proc_{v}": "_proc", f"_block_{v}": "_block"}))
            continue
        if p.keyed:
            sides.append(rows)
            continue
        bound.add(v)
        ready = [q for q in todo if variables(q) <= bound]
        todo = [q for q in todo if q not in ready]
        plain = [condition(q) for q in ready if not isinstance(q, ModelPred)]
        learned = [condition(q) for q in ready if isinstance(q, ModelPred)]
        if out is None:
            out, rest = rows, plain + learned
        else:
            same = [F.col(f"_proc_{first}") == F.col(f"_proc_{v}"), F.col(f"_block_{first}") == F.col(f"_block_{v}")]
            out, rest = out.join(rows, reduce(and_, [*same, *plain])), learned
        if rest:
            out = out.where(reduce(and_, rest))
    if links:
        second = p.rule.vars[1]
        a, b, meet, lists = _in_order(*sides, first, second, links, held, lists=len(todo) == len(links))
        same = [F.col(f"_proc_{first}") == F.col(f"_proc_{second}"), F.col(f"_block_{first}") == F.col(f"_block_{second}")]
        out = a.join(b, reduce(and_, [*same, *meet, *[condition(q) for q in todo if not isinstance(q, ModelPred)]]))
        learned = [condition(q) for q in todo if isinstance(q, ModelPred)]
        out = out.where(reduce(and_, learned)) if learned else out
    elif p.keyed:
        out = _by_keys(p, *sides).where(reduce(and_, [condition(q) for q in sorted(todo, key=lambda q: isinstance(q, ModelPred))]))
    return out.select(*p.rule.vars), lists


def _by_keys(p: Planned, a: DataFrame, b: DataFrame) -> DataFrame:
    """Pairs of a block that share a key of the classifier, with all their columns. Only ids and keys meet; the texts come to
    the pairs that are left."""
    model, threshold, (first, second) = MODELS[p.keyed[0].model], p.keyed[0].threshold, p.rule.vars

    def light(df: DataFrame, v: str) -> DataFrame:
        return df.select(f"_proc_{v}", f"_block_{v}", v, F.col(f"_keys_{v}.n").alias(f"_n_{v}"), F.explode(f"_keys_{v}.ks").alias(f"_k_{v}"))

    same = [F.col(f"_{c}_{first}") == F.col(f"_{c}_{second}") for c in ("proc", "block", "k")]
    met = light(a, first).join(light(b, second), reduce(and_, [*same, model.alike(threshold, F.col(f"_n_{first}"), F.col(f"_n_{second}"))]))
    met = met.select(F.col(f"_proc_{first}").alias("_p"), F.col(f"_block_{first}").alias("_b"), F.col(first).alias("_1"), F.col(second).alias("_2")).distinct()
    at = lambda v, one: (F.col(f"_proc_{v}") == F.col("_p")) & (F.col(f"_block_{v}") == F.col("_b")) & (F.col(v) == F.col(one))
    return met.join(a.drop(f"_keys_{first}"), at(first, "_1")).join(b.drop(f"_keys_{second}"), at(second, "_2"))


def _with_keys(planned: list[Planned], rel: str, df: DataFrame) -> DataFrame:
    """The relation with the keys that classifiers find matches by, from all its tuples."""
    for p in planned:
        if p.keyed and p.rule.rel(p.keyed[0].v1) == rel:
            model, column = p.keyed
            x = F.col(model.attrs1[0])
            df = df.withColumn(column, MODELS[model.model].keys(model.threshold, df.select(x.alias("x")))(x))
    return df


class _Settings:
    """Session options for a while."""

    def __init__(self, spark, **options: str):
        self.spark, self.options = spark, {k.replace("__", "."): v for k, v in options.items()}

    def __enter__(self):
        self.before = {k: self.spark.conf.get(k, None) for k in self.options}
        for k, v in self.options.items():
            self.spark.conf.set(k, v)

    def __exit__(self, *_):
        for k, v in self.before.items():
            self.spark.conf.unset(k) if v is None else self.spark.conf.set(k, v)


@dataclass
class Ranges:
    """What planning needs to know of the data: extremes and distinct values of attributes. Kept between updates."""

    stats: dict[tuple[str, str], tuple]
    #: sorted points that ranges are cut at, where they aren't of even width
    points: dict[tuple[str, str], list] = field(default_factory=dict)

    @classmethod
    def of(cls, rules: list[Rule], db: Database, form: str = "even", revise: bool = False) -> Ranges:
        """Ranges of even width, or with form="quantile" of even depth; strings that are compared by order are cut by order,
        others hashed. `revise` adds ranges of what bounds a classifier, so that cells that can't match are dropped."""
        wanted: dict[str, set[str]] = {}
        for r in rules:
            for v, a in r.occurrences:
                wanted.setdefault(r.rel(v), set()).add(a)
        stats, points, asked = attr_stats(db, wanted), {}, {}
        for rel, a in {x for r in rules for x in ordered_strings(r, db)}:
            points[(rel, a)] = string_splits(db[rel], a, POINTS)
        if form == "quantile":
            for (rel, a), s in stats.items():
                if s[0] is not None and not any(x != x or abs(x) == float("inf") for x in s[:2]):
                    asked.setdefault(rel, {})[a] = numeric(a, db.types[rel][a]).cast("double")
        for r in rules if revise else ():
            for p, terms in measures(r).items():
                for (v, m), attrs in zip(terms, (p.attrs1, p.attrs2), strict=True):
                    asked.setdefault(r.rel(v), {})[m] = MODELS[p.model].measure(F.col(attrs[0])).cast("double")
        for rel, columns in asked.items():
            at = [i / POINTS for i in range(1, POINTS)]
            got = db[rel].agg(*[F.percentile_approx(x, at).alias(f"p{i}") for i, x in enumerate(columns.values())]).first()
            points |= {(rel, a): [x for x in p if x == x] for a, p in zip(columns, got, strict=True) if p}
        return cls(stats, points)


def _kept(wide: dict[str, DataFrame], rules: list[Rule], lists: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """Violations of all rules found in one job and stored by rule. Pairs of lists are stored as they are, and told apart when
    they are read."""
    if not wide:
        return {}
    spark = next(iter(wide.values())).sparkSession
    own = [r for r in rules if r.id in wide]
    width = max(len(r.vars) for r in own)
    # each task writes tuples of one rule, so files are left out by their statistics when one rule is read
    parts = [wide[r.id].select(F.lit(i).alias("rule"), *[(F.col(r.vars[k]) if k < len(r.vars) else F.lit(None).cast("string")).alias(f"t{k}") for k in range(width)]) for i, r in enumerate(own)]
    with _Settings(spark, spark__sql__requireAllClusterKeysForCoPartition="false"):
        all_ = stored(reduce(DataFrame.unionByName, parts))
        apart = {k: stored(df) for k, df in lists.items()}
    out = {r.id: all_.where(F.col("rule") == i).select(*[F.col(f"t{k}").alias(v) for k, v in enumerate(r.vars)]) for i, r in enumerate(own)}
    return out | {k: _told_apart(out[k], df) for k, df in apart.items()}


def run_blocks(rules: list[Rule], db: Database, frames: dict[str, DataFrame], n: int, skew: bool, shared_shuffle: bool, cost: Callable, marks: bool = False, changed: int | None = None, ranges: Ranges | None = None, focus: bool = True, deal: str = "makespan") -> tuple[dict[str, DataFrame], PlanReport]:
    """Frames are relations by name; with `marks` they have a column _mark, and one variable at least takes a marked tuple."""
    spark = next(iter(frames.values())).sparkSession
    shared_dir(spark)
    single = {r.id: detection_query(r, Database({k: (f.where("_mark = 1") if marks else f) for k, f in frames.items()}, db.specs)) for r in rules if len(r.atoms) == 1}
    rules = [r for r in rules if r.id not in single]
    if not rules:
        report = PlanReport(loads=[0.0] * n)
        report.shipped = spark.createDataFrame([], "rel string, tuples long")
        return single, report
    frames = {rel: frames[rel] for rel in sorted({a.rel for r in rules for a in r.atoms})}
    ranges = ranges or Ranges.of(rules, db)
    stats = ranges.stats
    planned = [Planned(r, db, n, stats, marks, focus=focus, points=ranges.points) for r in rules]
    held: list[DataFrame] = []
    frames = _swept(planned, frames, stats, held)
    sizes, total = block_sizes(planned, frames)
    rows, report = plan_places(planned, sizes, total, n, skew, cost, changed, stats, deal)
    places = Places(spark, rows)
    report.places_by_role = places.by_role
    roles = [(i, v) for i, r in enumerate(rules) for v in r.vars]
    groups = [roles] if shared_shuffle else [[x for x in roles if x[0] == i] for i in range(len(rules))]
    wide, lists, shipped = {}, {}, []
    for group in groups:
        routed = {}
        for rel in sorted({rules[i].rel(v) for i, v in group}):
            own = [(i, v) for i, v in group if rules[i].rel(v) == rel]
            # with adaptive execution off, the kept partitions are known to be those of the processors; a lost one is made anew
            with _Settings(spark, spark__sql__adaptive__enabled="false"):
                routed[rel] = _routed(planned, own, _with_keys([planned[i] for i in sorted({i for i, _ in own})], rel, frames[rel]), places, n).persist(StorageLevel.MEMORY_AND_DISK)
                shipped.append((rel, routed[rel].count()))
            report.exchanges += 1
        held += routed.values()
        for i in sorted({i for i, _ in group}):
            if planned[i].reach and not any(places.by_role.get(f"{i}.{v}") for v in rules[i].vars):
                # the sweep has left no block
                wide[rules[i].id] = frames[rules[i].atoms[0].rel].where(F.lit(False)).select(*[F.col(TID).alias(v) for v in rules[i].vars])
                continue
            wide[rules[i].id], some = _units(planned[i], i, routed, places, held)
            if some is not None:
                lists[rules[i].id] = some
    report.shipped = spark.createDataFrame(shipped, "rel string, n long").groupBy("rel").agg(F.sum("n").alias("tuples"))
    report.plans = wide | {k: _told_apart(wide[k], df) for k, df in lists.items()}
    out = single | _kept(wide, rules, lists)
    for df in held:
        df.unpersist()
    return out, report


def detect_blocks(rules: RuleSet | list[Rule], db: Database, n: int = 8, skew: bool = True, shared_shuffle: bool = True, cost: Callable = cost_product, focus: bool = True, form: str = "even", revise: bool = False, deal: str = "makespan") -> tuple[dict[str, DataFrame], PlanReport]:
    """Violations by rule (one column of tuple ids for each variable), and the report of the plan. `form` and `revise` say
    how ranges are cut (see `Ranges.of`); with deal="even" blocks go to processors in turn, whatever their loads."""
    rules = list(rules)
    ranges = Ranges.of(rules, db, form, revise)
    return run_blocks(rules, db, {a.rel: db[a.rel] for r in rules for a in r.atoms}, n, skew, shared_shuffle, cost, ranges=ranges, focus=focus, deal=deal)


#: Processors that cells are made for where orders link the tuples. The driver holds up to n ** 4 places (n * n cells, a heavy
#: one in n * n parts), and the blocks of such rules are dealt out to all partitions again, so more would not help.
CELL_PROCESSORS = 12


def detect_cells(rule: Rule, db: Database, n: int | None = None) -> DataFrame:
    spark = db[rule.atoms[0].rel].sparkSession
    asked = max(4, int(spark.conf.get("spark.sql.shuffle.partitions")))
    return detect_blocks([rule], db, n or (min(asked, CELL_PROCESSORS) if order_links(rule, db) else asked))[0][rule.id]


def union_long(wide: dict[str, DataFrame], rules) -> DataFrame:
    return reduce(DataFrame.unionByName, [long_form(wide[r.id], r) for r in rules])
