import pytest

from quarrel.rules import Atom, CmpAttr, CmpConst, ModelPred, RuleError, RuleSet, classify, from_cfd, from_denial, from_fd, from_md, from_negative, holds, implied, parse_rule, purpose, satisfiable, validate

IDS = {"r": "id", "s": "id"}
TYPES = {"r": {"id": "bigint", "a": "string", "x": "int", "d": "date"}, "s": {"id": "bigint", "a": "string", "y": "double"}}


def test_text_form():
    r = parse_rule("r(t), s(u), t.a = u.a, t.x >= -3, sim[0.5](t.a, u.a), not link(t.a, t.x; u.a, u.y) => t.id != u.id")
    assert r.atoms == (Atom("r", "t"), Atom("s", "u"))
    assert r.body[1] == CmpConst("t", "x", ">=", -3)
    assert r.body[2] == ModelPred("sim", 0.5, "t", ("a",), "u", ("a",))
    assert r.body[3] == ModelPred("link", None, "t", ("a", "x"), "u", ("a", "y"), False)
    assert r.head == CmpAttr("t", "id", "!=", "u", "id")
    assert parse_rule("r(t), t.a = 'it''s' => t.x = 1").body[0].const == "it's"


@pytest.mark.parametrize("text", ["r(t) => r(u)", "r(t), t.a => t.x = 1", "r(t) => t.x = 1, t.x = 2", "r(t), t.a ~ 3 => t.x = 1", "r(t)", "r(t), t.x = => t.x = 1"])
def test_bad_text(text):
    with pytest.raises(RuleError):
        parse_rule(text)


@pytest.mark.parametrize("text", ["r(t) => u.x = 1", "q(t) => t.x = 1", "r(t) => t.z = 1", "r(t), s(u) => t.a = u.y", "r(t) => t.a = 1", "r(t), s(t) => t.id = 1"])
def test_not_well_formed(text):
    with pytest.raises(RuleError):
        validate(parse_rule(text), TYPES)


def test_times_may_be_written_as_text():
    validate(parse_rule("r(t) => t.d <= '2020-01-01'"), TYPES)


def test_classes_and_purposes():
    fd, cfd = from_fd("r", ["a"], "x"), from_cfd("r", ["a"], "x", {"a": "q", "x": 1})
    assert classify(fd, IDS) == {"cfd", "dc"} and purpose(fd, IDS) == "conflict"
    assert len(cfd.atoms) == 1 and "cfd" in classify(cfd, IDS)
    md = from_md("r", "s", [("a", "a")], [("jaccard", 0.8, "a", "a")], ("id", "id"))
    assert classify(md, IDS) == {"md"} and purpose(md, IDS) == "duplicate"
    negative = from_negative("r", "s", md.body, ("id", "id"))
    assert purpose(negative, IDS) == "mismatch"
    dc = from_denial([Atom("r", "t"), Atom("r", "u")], [CmpAttr("t", "x", "<", "u", "x"), CmpAttr("t", "d", ">", "u", "d")])
    assert dc.head == CmpAttr("t", "d", "<=", "u", "d") and classify(dc, IDS) == {"dc"}
    rules = RuleSet([fd, md, negative])
    assert len(rules.only("conflict", IDS)) == 1 and len(rules.only("identity", IDS)) == 2
    assert len(rules.without_models()) == 1 and len(rules.without_models("drop_predicate")) == 3


def test_nulls_are_unknown():
    row = {"t": {"x": None, "a": "q"}}
    assert holds(CmpConst("t", "x", "=", 1), row) is None
    assert holds(CmpConst("t", "a", "!=", "z"), row) is True


def test_static_analysis():
    a, b = parse_rule("r(t) => t.x >= 3"), parse_rule("r(t) => t.x <= 1")
    assert satisfiable([a], range(5)) and not satisfiable([a, b], range(5))
    weak, strong = parse_rule("r(t), r(u), t.a = u.a, t.x = u.x => t.d = u.d"), parse_rule("r(p), r(q), q.a = p.a => p.d = q.d")
    assert implied([strong], weak) and not implied([weak], strong)
