"""Rules: conjunctions of predicates over tuple variables that imply one more predicate.

Text form:  orders(o), lineitem(l), o.o_orderkey = l.l_orderkey, l.l_linestatus = 'O' => o.o_orderstatus != 'F'
A classifier is written name[threshold](v.attr, w.attr), with several attributes as (v.a, v.b; w.c, w.d).
"""

from __future__ import annotations

import re
from collections.abc import Callable, Iterable
from dataclasses import dataclass, field, replace
from itertools import product

NEGATED = {"=": "!=", "!=": "=", "<": ">=", ">=": "<", ">": "<=", "<=": ">"}
MIRRORED = {"=": "=", "!=": "!=", "<": ">", ">": "<", "<=": ">=", ">=": "<="}


class RuleError(ValueError):
    pass


@dataclass(frozen=True)
class Atom:
    rel: str
    var: str


@dataclass(frozen=True)
class CmpConst:
    var: str
    attr: str
    op: str
    const: object

    @property
    def terms(self):
        return ((self.var, self.attr),)

    def negated(self):
        return replace(self, op=NEGATED[self.op])


@dataclass(frozen=True)
class CmpAttr:
    v1: str
    a1: str
    op: str
    v2: str
    a2: str

    @property
    def terms(self):
        return ((self.v1, self.a1), (self.v2, self.a2))

    def negated(self):
        return replace(self, op=NEGATED[self.op])


@dataclass(frozen=True)
class ModelPred:
    model: str
    threshold: float | None
    v1: str
    attrs1: tuple[str, ...]
    v2: str
    attrs2: tuple[str, ...]
    positive: bool = True

    @property
    def terms(self):
        return tuple((self.v1, a) for a in self.attrs1) + tuple((self.v2, a) for a in self.attrs2)

    def negated(self):
        return replace(self, positive=not self.positive)


Predicate = CmpConst | CmpAttr | ModelPred


@dataclass(frozen=True)
class Rule:
    id: str
    atoms: tuple[Atom, ...]
    body: tuple[Predicate, ...]
    head: Predicate

    @property
    def vars(self) -> tuple[str, ...]:
        return tuple(a.var for a in self.atoms)

    def rel(self, var: str) -> str:
        return next(a.rel for a in self.atoms if a.var == var)

    @property
    def occurrences(self) -> tuple[tuple[str, str], ...]:
        """Attributes that take part, once for each variable."""
        return tuple(dict.fromkeys(t for p in (*self.body, self.head) for t in p.terms))

    @property
    def models(self) -> tuple[ModelPred, ...]:
        return tuple(p for p in (*self.body, self.head) if isinstance(p, ModelPred))

    @property
    def conflict_condition(self) -> tuple[Predicate, ...]:
        """What a violation satisfies."""
        return (*self.body, self.head.negated())


@dataclass
class RuleSet:
    rules: list[Rule] = field(default_factory=list)

    def __iter__(self):
        return iter(self.rules)

    def __len__(self):
        return len(self.rules)

    @property
    def size(self) -> int:
        """Predicates of all rules, atoms included."""
        return sum(len(r.atoms) + len(r.body) + 1 for r in self.rules)

    def attrs_by_relation(self) -> dict[str, set[str]]:
        out: dict[str, set[str]] = {}
        for r in self.rules:
            for a in r.atoms:
                out.setdefault(a.rel, set())
            for v, a in r.occurrences:
                out[r.rel(v)].add(a)
        return out

    def only(self, kind: str, ids: dict[str, str]) -> RuleSet:
        """`conflict`, or `identity` for duplicates and mismatches."""
        return RuleSet([r for r in self.rules if (purpose(r, ids) == "conflict") == (kind == "conflict")])

    def without_models(self, policy: str = "drop_rule") -> RuleSet:
        if policy == "drop_rule":
            return RuleSet([r for r in self.rules if not r.models])
        kept = []
        for r in self.rules:
            if not isinstance(r.head, ModelPred):
                kept.append(replace(r, body=tuple(p for p in r.body if not isinstance(p, ModelPred))))
        return RuleSet(kept)


_TOKEN = re.compile(r"\s*(?:(=>)|('(?:[^']|'')*')|(-?\d+\.\d+|-?\d+)|([A-Za-z_]\w*)|(<=|>=|!=|<>|=|<|>)|([\[\](),.;]))")


class _Parser:
    def __init__(self, text: str):
        self.toks, at = [], 0
        text = text.strip()
        while at < len(text):
            m = _TOKEN.match(text, at)
            if not m:
                raise RuleError(f"can't read {text[at:at + 20]!r}")
            kind = next(i for i, g in enumerate(m.groups()) if g is not None)
            self.toks.append((("arrow", "str", "num", "name", "op", "sym")[kind], m.group(kind + 1)))
            at = m.end()
        self.i = 0

    def peek(self, k: int = 0):
        return self.toks[self.i + k] if self.i + k < len(self.toks) else ("end", "")

    def take(self, kind: str, text: str | None = None) -> str:
        got = self.peek()
        if got[0] != kind or text is not None and got[1] != text:
            raise RuleError(f"{text or kind} expected, not {got[1]!r}")
        self.i += 1
        return got[1]

    def term(self) -> tuple[str, str]:
        v = self.take("name")
        self.take("sym", ".")
        return v, self.take("name")

    def terms(self) -> tuple[str, tuple[str, ...]]:
        v, a = self.term()
        attrs = [a]
        while self.peek()[1] == "," and self.peek(1)[0] == "name" and self.peek(2)[1] == "." and self.peek(1)[1] == v:
            self.take("sym", ",")
            attrs.append(self.term()[1])
        return v, tuple(attrs)

    def constant(self):
        kind, text = self.peek()
        self.i += 1
        if kind == "str":
            return text[1:-1].replace("''", "'")
        if kind == "num":
            return float(text) if "." in text else int(text)
        raise RuleError(f"a constant expected, not {text!r}")

    def item(self, negated: bool = False):
        name, nxt = self.peek(), self.peek(1)
        if name == ("name", "not") and nxt[0] == "name":
            self.i += 1
            return self.item(True)
        if nxt[1] == "[" or nxt[1] == "(" and self.peek(3)[1] == ".":
            model, threshold = self.take("name"), None
            if self.peek()[1] == "[":
                self.take("sym", "[")
                threshold = float(self.constant())
                self.take("sym", "]")
            self.take("sym", "(")
            v1, a1 = self.terms()
            self.take("sym", ";" if self.peek()[1] == ";" else ",")
            v2, a2 = self.terms()
            self.take("sym", ")")
            return ModelPred(model, threshold, v1, a1, v2, a2, not negated)
        if nxt[1] == "(":
            rel = self.take("name")
            self.take("sym", "(")
            var = self.take("name")
            self.take("sym", ")")
            return Atom(rel, var)
        v, a = self.term()
        op = self.take("op").replace("<>", "!=")
        if self.peek()[0] == "name":
            return CmpAttr(v, a, op, *self.term())
        return CmpConst(v, a, op, self.constant())


def parse_rule(text: str, id: str = "rule") -> Rule:  # noqa: A002
    p, items = _Parser(text), []
    while p.peek()[0] != "arrow":
        items.append(p.item())
        if p.peek()[1] == ",":
            p.take("sym", ",")
        elif p.peek()[0] != "arrow":
            raise RuleError(f"a comma or => expected, not {p.peek()[1]!r}")
    p.take("arrow")
    head = p.item()
    if p.peek()[0] != "end":
        raise RuleError(f"one head expected, then {p.peek()[1]!r} follows")
    if isinstance(head, Atom):
        raise RuleError("a relation atom can't be the head")
    return Rule(id, tuple(x for x in items if isinstance(x, Atom)), tuple(x for x in items if not isinstance(x, Atom)), head)


def _family(kind: str) -> str:
    kind = kind.lower()
    if any(k in kind for k in ("int", "long", "short", "byte", "double", "float", "decimal")) and not kind.startswith(("array", "struct", "map")):
        return "number"
    if kind.startswith("timestamp") or kind == "date":
        return "time"
    return kind


def validate(rule: Rule, types: dict[str, dict[str, str]]) -> Rule:
    """Raise RuleError unless variables are bound once, attributes exist and compared types go together."""
    if not rule.atoms:
        raise RuleError(f"{rule.id}: no relation")
    if len(set(rule.vars)) != len(rule.vars):
        raise RuleError(f"{rule.id}: a variable is bound twice")
    for a in rule.atoms:
        if a.rel not in types:
            raise RuleError(f"{rule.id}: unknown relation {a.rel}")
    for v, a in rule.occurrences:
        if v not in rule.vars:
            raise RuleError(f"{rule.id}: variable {v} isn't bound")
        if a not in types[rule.rel(v)]:
            raise RuleError(f"{rule.id}: {rule.rel(v)} has no {a}")
    kind = lambda v, a: _family(types[rule.rel(v)][a])
    for p in (*rule.body, rule.head):
        if isinstance(p, CmpAttr) and kind(p.v1, p.a1) != kind(p.v2, p.a2):
            raise RuleError(f"{rule.id}: {p.v1}.{p.a1} and {p.v2}.{p.a2} can't be compared")
        if isinstance(p, CmpConst):
            own, want = kind(p.var, p.attr), "number" if isinstance(p.const, int | float) else "string"
            if own != want and not (own == "time" and want == "string"):
                raise RuleError(f"{rule.id}: {p.var}.{p.attr} can't be compared with {p.const!r}")
    return rule


def purpose(rule: Rule, ids: dict[str, str]) -> str:
    """`duplicate` for heads id = id, `mismatch` for id != id, else `conflict`. ids: identity attribute by relation."""
    h = rule.head
    if isinstance(h, CmpAttr) and h.op in ("=", "!=") and h.a1 == ids.get(rule.rel(h.v1)) and h.a2 == ids.get(rule.rel(h.v2)):
        return "duplicate" if h.op == "=" else "mismatch"
    return "conflict"


def classify(rule: Rule, ids: dict[str, str]) -> set[str]:
    out = set()
    preds = (*rule.body, rule.head)
    if not rule.models:
        out.add("dc")
        if len({a.rel for a in rule.atoms}) == 1 and len(rule.atoms) <= 2 and all(p.op == "=" for p in preds):
            out.add("cfd")
    similar = all(isinstance(p, ModelPred) and p.positive or isinstance(p, CmpAttr) and p.op == "=" for p in rule.body)
    if len(rule.atoms) == 2 and similar and purpose(rule, ids) == "duplicate":
        out.add("md")
    return out


def from_fd(rel: str, lhs: Iterable[str], rhs: str, id: str = "fd") -> Rule:  # noqa: A002
    return from_cfd(rel, lhs, rhs, {}, id)


def from_cfd(rel: str, lhs: Iterable[str], rhs: str, pattern: dict[str, object], id: str = "cfd") -> Rule:  # noqa: A002
    """A constant pattern on `rhs` gives a rule on single tuples, otherwise pairs that agree on `lhs`."""
    lhs = tuple(lhs)
    consts = lambda v: tuple(CmpConst(v, a, "=", pattern[a]) for a in lhs if a in pattern)
    if rhs in pattern:
        return Rule(id, (Atom(rel, "t"),), consts("t"), CmpConst("t", rhs, "=", pattern[rhs]))
    return Rule(id, (Atom(rel, "t"), Atom(rel, "u")), tuple(CmpAttr("t", a, "=", "u", a) for a in lhs) + consts("t"), CmpAttr("t", rhs, "=", "u", rhs))


def from_denial(atoms: Iterable[Atom], preds: Iterable[Predicate], head_index: int = -1, id: str = "dc") -> Rule:  # noqa: A002
    """Predicates that must not all hold: one of them, negated, becomes the head."""
    preds = list(preds)
    head = preds.pop(head_index)
    return Rule(id, tuple(atoms), tuple(preds), head.negated())


def from_md(rel1: str, rel2: str, eq: Iterable[tuple[str, str]], sim: Iterable[tuple[str, float, str, str]], ident: tuple[str, str], id: str = "md") -> Rule:  # noqa: A002
    body = tuple(CmpAttr("t", a, "=", "u", b) for a, b in eq) + tuple(ModelPred(m, th, "t", (a,), "u", (b,)) for m, th, a, b in sim)
    return Rule(id, (Atom(rel1, "t"), Atom(rel2, "u")), body, CmpAttr("t", ident[0], "=", "u", ident[1]))


def from_negative(rel1: str, rel2: str, body: Iterable[Predicate], ident: tuple[str, str], id: str = "negative") -> Rule:  # noqa: A002
    return Rule(id, (Atom(rel1, "t"), Atom(rel2, "u")), tuple(body), CmpAttr("t", ident[0], "!=", "u", ident[1]))


Holds = Callable[[ModelPred, tuple, tuple], bool]
_OPS = {"=": lambda a, b: a == b, "!=": lambda a, b: a != b, "<": lambda a, b: a < b, "<=": lambda a, b: a <= b, ">": lambda a, b: a > b, ">=": lambda a, b: a >= b}


def holds(p: Predicate, row: dict[str, dict], model: Holds | None = None) -> bool | None:
    """Truth of a predicate for a valuation {var: tuple}; None if a null takes part."""
    values = [row[v][a] for v, a in p.terms]
    if any(x is None for x in values):
        return None
    if isinstance(p, CmpConst):
        return _OPS[p.op](values[0], p.const)
    if isinstance(p, CmpAttr):
        return _OPS[p.op](*values)
    k = len(p.attrs1)
    return bool(model(p, tuple(values[:k]), tuple(values[k:]))) == p.positive


def brute_force(rule: Rule, tables: dict[str, list[dict]], tid: Callable[[str, dict], str], model: Holds | None = None) -> set[tuple[str, ...]]:
    """All violations, by looking at every combination of tuples (for tests)."""
    out = set()
    for rows in product(*[tables[a.rel] for a in rule.atoms]):
        row = dict(zip(rule.vars, rows, strict=True))
        if all(holds(p, row, model) is True for p in rule.conflict_condition):
            out.add(tuple(tid(a.rel, r) for a, r in zip(rule.atoms, rows, strict=True)))
    return out


def satisfiable(rules: Iterable[Rule], domain: Iterable[object]) -> bool:
    """Whether a single tuple of values from `domain` satisfies all rules over one relation (sound, incomplete: witnesses
    of one tuple only; rules with classifiers are taken as satisfiable)."""
    rules = [r for r in rules if not r.models]
    attrs = sorted({a for r in rules for _, a in r.occurrences})
    for values in product(list(domain), repeat=len(attrs)):
        t = dict(zip(attrs, values, strict=True))
        try:
            if all(not all(holds(p, {v: t for v in r.vars}) is True for p in r.conflict_condition) for r in rules):
                return True
        except TypeError:
            continue
    return not attrs


def implied(rules: Iterable[Rule], rule: Rule) -> bool:
    """Sound test: another rule over the same relations has the same head and, after renaming, no more conditions."""
    def renamed(r: Rule, names: dict[str, str]) -> Rule:
        n = lambda p: replace(p, **{k: names[getattr(p, k)] for k in ("var", "v1", "v2") if hasattr(p, k)})
        return Rule(r.id, tuple(Atom(a.rel, names[a.var]) for a in r.atoms), tuple(n(p) for p in r.body), n(r.head))

    def turned(p: Predicate) -> set[Predicate]:
        return {p, CmpAttr(p.v2, p.a2, MIRRORED[p.op], p.v1, p.a1)} if isinstance(p, CmpAttr) else {p}

    have = set().union(*[turned(p) for p in rule.body]) if rule.body else set()
    for other in rules:
        options = [[v for v in rule.vars if rule.rel(v) == a.rel] for a in other.atoms]
        for pick in product(*options):
            r = renamed(other, dict(zip(other.vars, pick, strict=True)))
            if r.head in turned(rule.head) and all(p in have for p in r.body):
                return True
    return False
