"""The worked example (own data), random data against brute force, variants and increments against recomputation."""

import random
from datetime import date

import pytest
from pyspark.sql import functions as F

from quarrel.functions.models import MODELS, plain
from quarrel.plans import blocks, compile, delta
from quarrel.rules import brute_force, parse_rule
from quarrel.sources.tables import TID, Database, RelationSpec

ACCT = "_t string, person string, likes string, tier int, spent int, opened date, last_seen date, card string, phone string"
D = date.fromisoformat
ROWS = [
    ("r1", "a1", "toys and clothes for kids", 6, 3500, D("2018-01-01"), D("2019-06-01"), "c1", "p1"),
    ("r2", "a2", "fishing rods", 5, 900, D("2015-01-01"), D("2019-06-02"), "c2", "p2"),
    ("r3", "a3", "clothes and toys for kids", 5, 50, D("2015-06-01"), D("2015-05-01"), "c1", "p3"),
    ("r4", "a4", "garden tools", 10, 2000, D("2019-01-01"), D("2019-06-03"), "c4", "p4"),
    ("r5", "a2", "computer games", 4, 100, D("2016-06-01"), D("2019-06-02"), "c5", "p5"),
]
NEW = ("r6", "a6", "tea", 5, 70, D("2018-12-13"), D("2019-06-04"), "c6", "p6")
PHONES = [("m1", "p1", D("2019-06-01"), "Oslo"), ("m2", "p2", D("2019-06-02"), "Rome"), ("m3", "p3", D("2015-05-01"), "Lima"), ("m4", "p4", D("2019-06-03"), "Oslo"), ("m5", "p5", D("2019-06-02"), "Cairo")]
SPECS = {"acct": RelationSpec("acct", "person", "_t"), "phones": RelationSpec("phones", "num", "_t")}
SAME_CARD = parse_rule("acct(a), acct(b), a.card = b.card, jaccard[0.8](a.likes, b.likes) => a.person = b.person", "same_card")
PLACES = parse_rule("acct(a), acct(b), phones(m), phones(n), a.last_seen = b.last_seen, a.phone = m.num, b.phone = n.num, m.seen = a.last_seen, n.seen = b.last_seen, m.place != n.place => a.person != b.person", "places")
OPENED = parse_rule("acct(a) => a.opened <= a.last_seen", "opened")
RANK = parse_rule("acct(a), acct(b), a.opened <= b.opened, a.spent >= b.spent => a.tier >= b.tier", "rank")


@pytest.fixture(scope="module")
def db(spark):
    return Database.of({"acct": spark.createDataFrame(ROWS, ACCT), "phones": spark.createDataFrame(PHONES, "_t string, num string, seen date, place string")}, SPECS)


def rows(df):
    return sorted(tuple(r) for r in df.collect())


@pytest.mark.parametrize(("rule", "want"), [(SAME_CARD, [("r1", "r3"), ("r3", "r1")]), (PLACES, [("r2", "r5", "m2", "m5"), ("r5", "r2", "m5", "m2")]), (OPENED, [("r3",)]), (RANK, [("r1", "r4")])])
def test_worked_example(db, rule, want):
    assert rows(compile.detection_query(rule, db)) == want
    assert rows(compile.detect_native(rule, db)) == want
    assert rows(blocks.detect_blocks([rule], db, 4)[0][rule.id]) == want


def test_all_rules_share_one_shuffle(db):
    rules = [SAME_CARD, PLACES, OPENED, RANK]
    for options in ({}, {"skew": False}, {"shared_shuffle": False}):
        wide, report = blocks.detect_blocks(rules, db, 4, **options)
        assert {k: len(rows(v)) for k, v in wide.items()} == {"same_card": 2, "places": 2, "opened": 1, "rank": 1}
        shipped = {r.rel: r.tuples for r in report.shipped.collect()}
        if options.get("shared_shuffle", True):
            assert shipped["acct"] <= 5 * 4  # a tuple is on a processor once
    assert compile.has_violation(rules, db) and not compile.satisfies(rules, db)


def test_update_of_the_example(db, spark):
    ins = SPECS["acct"].prepared(spark.createDataFrame([NEW], ACCT))
    up = delta.Update(db, {"acct": ins}, {"acct": db["acct"].where("_t = 'r4'")})
    for form in ("telescoped", "composite"):
        plus, minus = delta.delta_serial(RANK, up, form)
        assert rows(plus) == [("r5", "r6")] and rows(minus) == [("r1", "r4")]
    plus, minus, _ = delta.delta_blocks([RANK], up, 4)
    assert rows(plus["rank"]) == [("r5", "r6")] and rows(minus["rank"]) == [("r1", "r4")]
    stored = compile.detection_query(RANK, db)
    assert rows(delta.removed_from_store(stored, RANK, up.dels)) == [("r1", "r4")]
    assert rows(delta.maintain(stored, plus["rank"], minus["rank"])) == [("r5", "r6")] == rows(compile.detection_query(RANK, up.after))


def test_sixty_four_candidates_leave_twenty_seven():
    share = blocks.shares(RANK, 8)
    assert len(share) == 6 and set(share.values()) == {2}
    spent = blocks.integer_ranges(50, 3500, 2)
    assert spent == [(50, 1775), (1776, 3500)]
    ranges = {t: spent if t[1] == "spent" else blocks.integer_ranges(0, 100, 2) for t in share}
    assert len(blocks.build_cells(RANK, ranges)) == 27


def test_fragment_forms(spark):
    df = spark.createDataFrame([(50.0,), (1775.0,), (1776.0,), (3500.0,), (None,)], "x double")
    assert [r[0] for r in df.select(blocks.fragment(F.col("x"), 50, 3500, 2)).collect()] == [1, 1, 2, 2, None]
    assert [r[0] for r in df.select(blocks.fragment(F.col("x"), 50, 3500, 2, "printed")).collect()] == [1, 1, 1, 2, None]


@pytest.mark.parametrize(("x", "m", "r"), [(64, 6, 2), (63, 6, 1), (10**12, 3, 10**4), (25, 2, 5), (1, 4, 1)])
def test_integer_root(x, m, r):
    assert blocks.iroot(x, m) == r


def test_splitter():
    assert blocks.dividable([100, 100], 5) == ([0, 1], 20.0)
    assert blocks.division(100, 20.0) == (5, 0.0)
    chosen, bm = blocks.dividable([105, 100], 5)
    assert bm == pytest.approx(20.494, abs=1e-3)
    assert [blocks.division(s, bm) for s in (105, 100)] == [(5, 0.2), (4, 0.25)]
    assert blocks.dividable([1000, 3], 10) == ([0], 10.0)
    assert blocks.split_heavy({"a": 1000, "b": 3}, 10) == {"a": 100, "b": 1}
    assert blocks.dividable([1, 1], 4)[0] == []
    assert len(blocks.dividable([9] * 6, 4)[0]) == 5
    assert blocks.is_heavy([3, 3], 10, 8, 2) and not blocks.is_heavy([1, 1], 10, 8, 2)
    assert blocks.split_heavy({"a": 3, "b": 3}, 8) == {"a": 3, "b": 3}
    for size in range(1, 200, 7):
        div, extn = blocks.division(size, benchmark := max((size * 50 / 25) ** 0.5, 1))
        if div:
            assert -(-size // div) <= (1 + extn) * benchmark + 1
    assert not blocks.is_heavy_signed([10**9], 1, 10, 2, 1)


def test_makespan():
    assert blocks.assign_makespan([7, 6, 5, 4, 3], 2) == [0, 1, 1, 0, 0]
    rng = random.Random(0)
    for _ in range(30):
        loads = [rng.randint(1, 50) for _ in range(20)]
        for order in ("given", "lpt"):
            put = blocks.assign_makespan(loads, 4, order)
            assert max(sum(x for x, p in zip(loads, put, strict=True) if p == q) for q in range(4)) <= sum(loads) / 4 + max(loads)


@pytest.fixture(scope="module")
def random_db(spark):
    rng = random.Random(4)
    value = lambda n: rng.choice([None, *range(n)])
    r = [(f"r{i}", i, value(4), value(30), rng.choice(["x", "y", None, "é"])) for i in range(60)] + [(f"h{i}", 100 + i, 1, 7, "x") for i in range(30)]
    s = [(f"s{i}", value(40), value(4), float(rng.choice([0.0, -0.0, 1.5, 2.5, float("nan")]))) for i in range(40)]
    specs = {"r": RelationSpec("r", "id", "_t"), "s": RelationSpec("s", "id", "_t")}
    return Database.of({"r": spark.createDataFrame(r, "_t string, id long, k int, x int, a string"), "s": spark.createDataFrame(s, "_t string, id long, k int, y double")}, specs), r, s


RANDOM_RULES = [
    "r(t), r(u), t.k = u.k, t.x < u.x => t.id <= u.id",
    "r(t), r(u), t.x < u.x, t.id > u.id => t.k >= u.k",
    "r(t), s(u), t.k = u.k, t.x != u.id => t.a = 'x'",
    "r(t), r(u), t.a = u.a, t.k = u.k => t.x = u.x",
    "r(t), s(u), r(v), t.k = u.k, v.x = t.x, v.id > u.id => v.a != t.a",
    "r(t), s(u) => t.id >= u.id",
    "r(t), r(u), t.a <= u.a, t.x < u.x => t.a = u.a",
    "r(t), r(u), t.k = u.k, edit[0](t.a, u.a) => t.x = u.x",
]


@pytest.mark.parametrize("text", RANDOM_RULES)
def test_every_plan_equals_brute_force(random_db, text):
    db, r, s = random_db
    rule = parse_rule(text)
    tables = {"r": [dict(zip(("_t", "id", "k", "x", "a"), x, strict=True)) for x in r], "s": [dict(zip(("_t", "id", "k", "y"), x, strict=True)) for x in s]}
    want = sorted(brute_force(rule, tables, lambda _, t: t["_t"], plain))
    assert rows(compile.detection_query(rule, db)) == want
    assert rows(blocks.detect_blocks([rule], db, 5)[0][rule.id]) == want
    assert rows(blocks.detect_blocks([rule], db, 5, form="quantile", revise=True, deal="even")[0][rule.id]) == want


def test_string_ranges_are_cut_by_order(spark):
    values = ["", "a", "ab", "b", "é", "z", "\U0001f600", "a" * 100]
    df = spark.createDataFrame([(x,) for x in values] + [(None,)], "x string")
    splits = blocks.string_splits(df, "x", 4)
    assert splits == sorted(splits, key=str.encode) and len(splits) == 3
    got = {r.x: r.n for r in df.select("x", blocks.by_splits(F.col("x"), splits).alias("n")).collect()}
    ranges = blocks.split_ranges(splits)
    assert got.pop(None) is None
    assert all(ranges[n - 1][0] <= x.encode() < ranges[n - 1][1] for x, n in got.items())


def test_classifier_drops_ranges_that_cannot_match(spark):
    rng = random.Random(5)
    texts = [" ".join(f"w{rng.randint(0, 30)}" for _ in range(rng.choice([1, 2, 3, 20, 30]))) for _ in range(60)]
    df = spark.createDataFrame([(f"t{i}", i, x) for i, x in enumerate([*texts, texts[0], texts[1] + " w1", None])], "_t string, id long, a string")
    db = Database.of({"r": df}, {"r": SPECS_R})
    rule = parse_rule("r(t), r(u), jaccard[0.8](t.a, u.a) => t.id = u.id")
    found, report = blocks.detect_blocks([rule], db, 6, revise=True)
    assert rows(found[rule.id]) == rows(compile.detection_query(rule, db)) != []
    assert 0 < report.cells < report.candidates


ORDER_RULES = [
    "r(t), r(u), t.id < u.id => t.x <= u.x",
    "r(t), r(u), t.x <= u.x, t.y >= u.y => t.id >= u.id",
    "r(t), r(u), u.x >= t.x => t.y > u.y",
    "r(t), s(u), t.id < u.k, t.x < u.z => t.id >= u.k",
    "r(t), r(u), t.x < u.x, t.y != u.y => t.y < u.y",
]


@pytest.fixture(scope="module")
def order_db(spark):
    """Nulls, NaN, both zeros, and values that many tuples have."""
    rng = random.Random(3)
    value = lambda: rng.choice([None, float("nan"), 0.0, -0.0, 1.5, *[float(rng.randint(-50, 50)) for _ in range(10)]])
    r = spark.createDataFrame([(f"t{i}", i, value(), value() if i % 2 else float(rng.randint(0, 3))) for i in range(150)], "_t string, id long, x double, y double")
    s = spark.createDataFrame([(f"s{i}", rng.choice([None, *range(60)]), float(rng.randint(0, 9))) for i in range(90)], "_t string, k int, z double")
    return Database.of({"r": r, "s": s}, {"r": RelationSpec("r", "id", "_t"), "s": RelationSpec("s", "k", "_t")})


@pytest.mark.parametrize("text", ORDER_RULES)
def test_blocks_in_order_equal_plain_join(order_db, monkeypatch, text):
    monkeypatch.setattr(blocks, "GROUP", 4)
    rule = parse_rule(text)
    assert len(blocks.order_links(rule, order_db)) == 2
    assert rows(blocks.detect_blocks([rule], order_db, 3)[0][rule.id]) == rows(compile.detection_query(rule, order_db)) != []


def test_ordered_tuples_are_not_compared_pair_by_pair(spark):
    """Keys of a block in order: no pair meets that is not looked at by group, and next to none do where all is in order."""
    rule = parse_rule("r(t), r(u), t.id < u.id => t.x <= u.x")
    df = spark.range(20000).select(F.col("id").cast("string").alias("_t"), "id", (F.col("id") * 2.0 - F.when(F.col("id") == 9999, 9.0).otherwise(0.0)).alias("x"))
    db = Database.of({"r": df}, {"r": RelationSpec("r", "id", "_t")})
    found, report = blocks.detect_blocks([rule], db, 2)
    assert rows(found[rule.id]) == [(str(i), "9999") for i in range(9995, 9999)]
    plan = report.plans[rule.id]._jdf.queryExecution().optimizedPlan().toString()
    assert "_k_t" in plan and "Window" in plan


@pytest.mark.parametrize(
    "options",
    [
        {"shared_shuffle": False},
        {"cost": blocks.cost_join},
        {},
        {"deal": "even"},
        {"skew": False},
    ],
)
def test_variants_of_blocks_join_in_order(order_db, monkeypatch, options):
    """Each variant finds the violations of the plain join, by the keys that spare it the pairs of a block."""
    monkeypatch.setattr(blocks, "GROUP", 4)
    rule = parse_rule(ORDER_RULES[0])
    found, report = blocks.detect_blocks([rule], order_db, 3, **options)
    assert rows(found[rule.id]) == rows(compile.detection_query(rule, order_db)) != []
    assert "_k_t" in report.plans[rule.id]._jdf.queryExecution().optimizedPlan().toString()


@pytest.mark.parametrize(
    "options",
    [
        {"shared_shuffle": False},
        {"cost": blocks.cost_join},
        {},
        {"deal": "even"},
        {"skew": False},
    ],
)
def test_tuples_in_order_get_no_place(spark, options):
    """What the sweep tells to be in no violation is not routed, whatever the variant: here all but a late tuple and the 4 before it,
    and all of a relation that is in order."""
    rule = parse_rule("r(t), r(u), t.id < u.id => t.x <= u.x")
    for late, want in ((9.0, [(str(i), "1500") for i in range(1496, 1500)]), (0.0, [])):
        df = spark.range(3000).select(F.col("id").cast("string").alias("_t"), "id", (F.col("id") * 2.0 - F.when(F.col("id") == 1500, late).otherwise(0.0)).alias("x"))
        found, report = blocks.detect_blocks([rule], Database.of({"r": df}, {"r": RelationSpec("r", "id", "_t")}), 4, **options)
        assert rows(found[rule.id]) == want
        assert sum(r.tuples for r in report.shipped.collect()) <= 4 * len(want)


@pytest.mark.parametrize(
    "options",
    [
        {"cost": blocks.cost_join},
        {},
        {"deal": "even"},
        {"skew": False},
    ],
)
def test_violations_are_kept_as_pairs_of_lists(spark, monkeypatch, options):
    """Two copies with later keys and the same values are in violation nearly pair by pair: what is stored grows with the tuples,
    what is returned are all pairs. One value has many tuples."""
    monkeypatch.setattr(blocks, "GROUP", 4)
    monkeypatch.setattr(blocks, "LISTED_TOGETHER", 16)
    kept = []
    monkeypatch.setattr(blocks, "stored", lambda df, f=blocks.stored: kept.append(f(df)) or kept[-1])
    rule = parse_rule("r(t), r(u), t.id < u.id => t.x < u.x")
    df = spark.range(600).select(F.col("id").cast("string").alias("_t"), "id", F.greatest(F.col("id") % 300, F.lit(60)).cast("double").alias("x"))
    db = Database.of({"r": df}, {"r": RelationSpec("r", "id", "_t")})
    found = blocks.detect_blocks([rule], db, 3, **options)[0][rule.id]
    want = rows(compile.detection_query(rule, db))
    assert len(want) > 45000
    assert rows(found) == want
    assert sum(x.count() for x in kept) < len(want) / 4
    assert max(x.select(F.max(F.greatest(*[F.size(c) for c in x.columns]))).first()[0] for x in kept if x.dtypes[0][1] == "array<string>") < 16 + 4 * 4


@pytest.mark.parametrize("options", [{}, {"deal": "even"}, {"skew": False}])
def test_lists_of_violations_do_not_grow_with_the_pairs(spark, monkeypatch, options):
    """Lists follow the second order, so a tuple is kept once for each range of the first one, however many tuples it is in violation with.
    What is returned are all pairs, ties included."""
    monkeypatch.setattr(blocks, "GROUP", 4)
    monkeypatch.setattr(blocks, "TOLD_TOGETHER", 8)
    kept = []
    monkeypatch.setattr(blocks, "stored", lambda df, f=blocks.stored: kept.append(f(df)) or kept[-1])
    df = spark.range(600).select(F.col("id").cast("string").alias("_t"), "id", F.greatest(F.col("id") % 300, F.lit(60)).cast("double").alias("x"))
    db = Database.of({"r": df}, {"r": RelationSpec("r", "id", "_t")})
    rule = parse_rule("r(t), r(u), t.id < u.id => t.x < u.x")
    found, report = blocks.detect_blocks([rule], db, 3, **options)
    assert rows(found[rule.id]) == rows(compile.detection_query(rule, db))
    shipped = sum(r.tuples for r in report.shipped.collect())
    lists = [x for x in kept if x.dtypes[0][1] == "array<string>"]
    held = sum(x.select(F.sum(F.size("t") + F.size("u"))).first()[0] for x in lists)
    assert len(lists) == 1 and held < 2 * shipped, (held, shipped)


@pytest.mark.parametrize(
    "text",
    [
        "r(t), r(u), t.id < u.id, t.y >= 1, u.x != 1.5 => t.x <= u.x",
        "r(t), r(u), t.id >= u.id, u.y < 3 => t.x < u.x",
        "r(t), r(u), t.at > u.at => t.id > u.y",
    ],
)
def test_sweeps_keep_all_violations(order_db, monkeypatch, text):
    """Conditions on single tuples, ties, nulls and times without a zone, with parts of a few tuples."""
    monkeypatch.setattr(blocks, "GROUP", 4)
    timed = order_db["r"].withColumn("at", F.expr("timestamp_ntz'2024-03-31 00:00:00' + make_dt_interval(0, 0, cast(pmod(id * 37, 50) * 6 as int))"))
    db = Database.of({"r": timed}, {"r": RelationSpec("r", "id", "_t")})
    rule = parse_rule(text)
    assert blocks.swept_links(rule, db, {})
    assert rows(blocks.detect_blocks([rule], db, 3)[0][rule.id]) == rows(compile.detection_query(rule, db)) != []


def test_cells_of_many_partitions_stay_few(spark, monkeypatch):
    """The table of places that the driver holds does not grow with the partitions."""
    seen, plan = [], blocks.plan_places
    monkeypatch.setattr(blocks, "plan_places", lambda *a, **k: seen.append(plan(*a, **k)) or seen[-1])
    rng = random.Random(8)
    db = Database.of({"r": spark.createDataFrame([(str(i), i, rng.random()) for i in range(500)], "_t string, id long, x double")}, {"r": RelationSpec("r", "id", "_t")})
    rule = parse_rule("r(t), r(u), t.id < u.id => t.x <= u.x")
    with blocks._Settings(spark, spark__sql__shuffle__partitions="30"):
        assert blocks.detect_cells(rule, db).count() == compile.detection_query(rule, db).count()
    assert len(seen[0][0]) <= 2 * blocks.CELL_PROCESSORS**4 and len(seen[0][1].loads) == blocks.CELL_PROCESSORS


def test_texts_of_a_block_meet_by_rare_tokens(spark):
    """Texts that share frequent tokens only do not meet; those that are alike, empty ones and copies included, all do."""
    rng = random.Random(9)
    texts = [" ".join(["the", "of", *[f"w{rng.randint(0, 400)}" for _ in range(20)]]) for _ in range(200)]
    texts += [texts[0], texts[0] + " more", texts[1].upper(), "", "", "the", None]
    db = Database.of({"r": spark.createDataFrame([(f"t{i}", i, x) for i, x in enumerate(texts)], "_t string, id long, a string")}, {"r": SPECS_R})
    rule = parse_rule("r(t), r(u), jaccard[0.8](t.a, u.a) => t.id = u.id")
    found, report = blocks.detect_blocks([rule], db, 3, revise=True)
    assert rows(found[rule.id]) == rows(compile.detection_query(rule, db)) != []
    assert "_k_t" in report.plans[rule.id]._jdf.queryExecution().optimizedPlan().toString()


def test_even_dealing():
    assert blocks.assign_even(7, 3) == [0, 1, 2, 0, 1, 2, 0]


def test_increments_equal_recomputation(random_db, spark):
    db, _, _ = random_db
    ins = SPECS_R.prepared(spark.createDataFrame([("n1", 900, 2, 99, "x"), ("n2", -5, 1, -40, "y")], "_t string, id long, k int, x int, a string")).select(*db["r"].columns)
    up = delta.Update(db, {"r": ins}, {"r": db["r"].where("id % 7 = 3"), "s": db["s"].where("k = 2")})
    for text in RANDOM_RULES[:3]:
        rule = parse_rule(text)
        before, after = set(rows(compile.detection_query(rule, db))), set(rows(compile.detection_query(rule, up.after)))
        plus, minus = delta.delta_serial(rule, up)
        assert (rows(plus), rows(minus)) == (sorted(after - before), sorted(before - after))
        plus, minus, _ = delta.delta_blocks([rule], up, 4)
        assert (rows(plus[rule.id]), rows(minus[rule.id])) == (sorted(after - before), sorted(before - after))


SPECS_R = RelationSpec("r", "id", "_t")


def test_normalize(spark):
    old = spark.createDataFrame([(1, "a"), (2, "b"), (3, "c")], "k int, v string")
    d = spark.createDataFrame([("ins", 1, "a"), ("del", 2, "b"), ("ins", 2, "B"), ("del", 9, "z"), ("ins", 4, "d"), ("del", 3, "c")], "op string, k int, v string")
    assert rows(delta.normalize(d, old, ["k"])) == [("del", 2, "b"), ("del", 3, "c"), ("ins", 2, "B"), ("ins", 4, "d")]


def test_skewed_key_is_balanced_by_splitting(spark):
    df = spark.createDataFrame([(f"t{i}", i, 1 if i < 900 else i) for i in range(1000)], "_t string, id long, k long")
    db = Database.of({"r": df}, {"r": SPECS_R})
    rule = parse_rule("r(t), r(u), t.k = u.k => t.k != u.k")
    _, whole = blocks.detect_blocks([rule], db, 8, skew=False)
    _, split = blocks.detect_blocks([rule], db, 8)
    assert whole.balance > 3 and split.balance < 2


def test_fds_in_one_query(spark):
    df = spark.createDataFrame([("a", 1, 1, 5), ("b", 1, 2, 5), ("c", 2, None, 5), ("d", 2, 7, None), ("e", None, 1, 1), ("f", None, 2, 2)], f"{TID} string, k int, x int, y int")
    assert rows(compile.detect_fds(df, [(["k"], "x"), (["k"], "y")])) == [(0, "a"), (0, "b")]


def test_order_sweep_equals_pairs(spark):
    rng = random.Random(1)
    data = [(f"t{i}", rng.randint(0, 20), rng.randint(0, 50)) for i in range(80)]
    df = spark.createDataFrame(data, f"{TID} string, b int, v int")
    want = sorted({(x[0],) for x in data for y in data if x[1] < y[1] and x[2] > y[2] or x[1] > y[1] and x[2] < y[2]})
    assert rows(compile.order_rule_tuples(df, "b", "v")) == want


def test_empty_relations(spark, db):
    empty = db.replaced(acct=db["acct"].limit(0))
    for rule in (SAME_CARD, RANK, OPENED):
        assert rows(compile.detection_query(rule, empty)) == rows(blocks.detect_blocks([rule], empty, 4)[0][rule.id]) == []


@pytest.mark.parametrize("model", ["jaccard", "contains", "cosine"])
def test_blocking_loses_no_match(spark, model):
    rng = random.Random(2)
    if model == "cosine":
        import math

        data = []
        for i in range(60):
            t = rng.random() * 6.3
            data.append((f"{i}", [math.cos(t), math.sin(t), rng.random() * 0.1]))
        df, threshold = spark.createDataFrame(data, f"{TID} string, x array<double>"), 0.97
    else:
        data = [(f"{i}", " ".join(rng.choice("abcdefgh") * 2 for _ in range(rng.randint(1, 7)))) for i in range(80)]
        df, threshold = spark.createDataFrame(data, f"{TID} string, x string"), 0.6 if model == "jaccard" else None
    want = sorted((a, b) for a, x in data for b, y in data if MODELS[model].holds(threshold, (x,), (y,)))
    assert rows(compile.match_table(model, threshold, df, "x", df, "x")) == want


def test_three_rules_take_one_exchange_a_relation_and_every_processor(spark):
    n, rng = 8, random.Random(3)
    o = spark.createDataFrame([(f"o{i}", i, i % 40, rng.choice("FOP")) for i in range(400)], "_t string, id long, cust long, state string")
    li = spark.createDataFrame([(f"l{i}", rng.randrange(400), rng.choice("FO"), rng.randrange(50)) for i in range(1500)], "_t string, id long, state string, q int")
    c = spark.createDataFrame([(f"c{i}", i, rng.randrange(3)) for i in range(40)], "_t string, id long, kind int")
    db = Database.of({"o": o, "l": li, "c": c}, {k: RelationSpec(k, "id", "_t") for k in "olc"})
    rules = [parse_rule(t, f"x{i}") for i, t in enumerate(("o(a), l(b), a.id = b.id, b.state = 'O' => a.state != 'F'", "o(a), l(b), a.id = b.id => b.q >= 2", "c(u), o(a), o(b), u.id = a.cust, u.id = b.cust, a.state != b.state => u.kind = 1"))]
    before = spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition", None), spark.conf.get("spark.sql.adaptive.enabled")
    wide, shared = blocks.detect_blocks(rules, db, n)
    _, apart = blocks.detect_blocks(rules, db, n, shared_shuffle=False)
    assert (spark.conf.get("spark.sql.requireAllClusterKeysForCoPartition", None), spark.conf.get("spark.sql.adaptive.enabled")) == before
    for r in rules:
        assert rows(wide[r.id]) == rows(compile.detection_query(r, db))
    assert (shared.exchanges, apart.exchanges) == (3, 6)
    sent = lambda rep: sum(r.tuples for r in rep.shipped.collect())
    assert 0 < sent(shared) < sent(apart)
    # the local joins add no exchange: what they read is dealt out by processor already
    for plan in shared.plans.values():
        with blocks._Settings(spark, spark__sql__requireAllClusterKeysForCoPartition="false", spark__sql__adaptive__enabled="false", spark__sql__autoBroadcastJoinThreshold="-1"):
            text = plan.select(*plan.columns)._jdf.queryExecution().executedPlan().toString()
        # outside of the kept relations, whose own plans are printed below their scan
        own = [line for line in text.split("\n") if "Exchange" in line and "hashpartitioning" in line]
        assert not own, text
    places = [x[3] for role in shared.places_by_role.values() for items in role.values() for x in items]
    assert set(places) == set(range(n)) and shared.balance < 2


def test_smaller_databases_have_no_other_violations(random_db):
    """Violations of a part of the tuples are those of all that lie in the part."""
    db, _, _ = random_db
    part = db.replaced(r=db["r"].where("id % 3 <> 0"), s=db["s"].where("id % 4 <> 0"))
    kept = {name: {r[0] for r in part[name].select(TID).collect()} for name in ("r", "s")}
    for text in RANDOM_RULES[:5]:
        rule = parse_rule(text)
        whole, some = set(rows(compile.detection_query(rule, db))), set(rows(compile.detection_query(rule, part)))
        assert some == {v for v in whole if all(t in kept[rule.rel(x)] for t, x in zip(v, rule.vars, strict=True))}


@pytest.mark.parametrize("in_blocks", [False, True])
def test_detector_goes_on_from_update_to_update(random_db, spark, in_blocks):
    db, _, _ = random_db
    rules = [parse_rule(t, f"x{i}") for i, t in enumerate((RANDOM_RULES[0], RANDOM_RULES[2], "r(t) => t.x < 25"))]
    detector = delta.Detector(rules, db, 4, blocks=in_blocks)
    new = lambda data: SPECS_R.prepared(spark.createDataFrame(data, "_t string, id long, k int, x int, a string")).select(*db["r"].columns)
    now = db
    # the second update changes a tuple: its old form goes and another one with the same id comes
    for ins, dels in (({"r": new([("n1", 900, 2, 99, "x")])}, {"r": now["r"].where("id % 9 = 3")}), ({"r": new([("n1", 901, 1, -40, "y"), ("n2", 5, 3, 3, "z")])}, {"r": new([("n1", 900, 2, 99, "x")]), "s": now["s"].where("k = 2")})):
        after = delta.Update(now, ins, dels).after
        plus, minus = detector.apply(ins, dels)
        for r in rules:
            old, want = set(rows(compile.detection_query(r, now))), rows(compile.detection_query(r, after))
            assert rows(detector.violations[r.id]) == want
            assert set(rows(plus[r.id])) >= set(want) - old and set(rows(minus[r.id])) >= old - set(want)
        now = detector.db


def test_increments_read_only_what_meets_the_change(random_db, spark):
    """Of the old tuples, those that share a key with a changed one are joined; the others leave at the first join."""
    db, _, _ = random_db
    ins = SPECS_R.prepared(spark.createDataFrame([("n1", 900, 2, 99, "x")], "_t string, id long, k int, x int, a string")).select(*db["r"].columns)
    up = delta.Update(db, {"r": ins}, {}).stored()
    rule = parse_rule(RANDOM_RULES[0])
    plan = delta.contributed(rule, up.db, up.ins, "seeded")._jdf.queryExecution().executedPlan().toString()
    assert "BroadcastHashJoin" in plan and "SortMergeJoin" not in plan
    met = {r.tid for r in delta.affected(rule, up).collect()}
    assert met == {r[0] for r in db["r"].where("k = 2").select(TID).collect()}


def test_counts_of_many_rules_equal_single_ones(random_db):
    db, _, _ = random_db
    texts = [*RANDOM_RULES[:5], "r(t) => t.x < 25", "r(t), t.a = 'x' => t.k != 1", "r(t), r(u), t.k = u.k, t.a = u.a => t.id = u.id", "r(t), s(u), t.k = u.k, t.a = 'y' => u.id <= 5", "r(t), s(u), t.k = u.k, t.a = 'x' => u.id >= 5"]
    rules = [parse_rule(t, f"x{i}") for i, t in enumerate(texts)]
    got = {r.rule_id: r.n for r in compile.violation_counts(rules, db).collect()}
    assert got == {r.id: compile.detection_query(r, db).count() for r in rules}


def test_clusters_of_detectors_take_the_label_of_their_cells(spark):
    from quarrel import baselines

    rows_ = [(f"t{i}", i, "odd!" if i in (3, 50, 700) else "rare" if i in (5, 60, 800) else "usual") for i in range(2000)]
    db = Database.of({"r": spark.createDataFrame(rows_, "_t string, id long, a string")}, {"r": RelationSpec("r", "id", "_t")})
    truth = spark.createDataFrame([("r", f"{t}", "a") for t in ("t3", "t50", "t700")], "rel string, tid string, col string")
    assert rows(baselines.ensemble(db, "r", ["a"], truth)) == [("r", t) for t in ("t3", "t50", "t700")]
    assert len(rows(baselines.ensemble(db, "r", ["a"]))) == 6


def test_accuracy_by_origin(spark):
    from quarrel import quality

    truth = spark.createDataFrame([("r", "1", "old"), ("r", "2", "old"), ("r", "3", "new")], "rel string, tid string, origin string")
    found = spark.createDataFrame([("r", "1"), ("r", "3"), ("r", "9")], "rel string, tid string")
    got = {r.origin: (r.found, r.true, r.hits, r.precision, r.recall) for r in quality.accuracy_by_origin(found, truth).collect()}
    assert got == {"old": (2, 2, 1, 0.5, 0.5), "new": (2, 1, 1, 0.5, 1.0)}


def test_summary_features_compare_texts_by_their_edits(spark):
    """Texts that are no numbers have a likeness of their own, nulls have none; values are cast by row, not by pair."""
    from quarrel.functions.models import SummaryLogistic

    df = spark.createDataFrame([("abcd", "abcx", 10.0, 5.0), ("abcd", None, None, 5.0), ("12", "24", 1.0, -9.0)], "a string, b string, x double, y double")
    cols = {c: SummaryLogistic.prepared(F.col(c)) for c in "abxy"}
    own = SummaryLogistic.features([F.col("a"), F.col("x")], [F.col("b"), F.col("y")])
    got = df.select(*[c.alias(k) for k, c in cols.items()]).select(*[f.alias(f"f{i}") for i, f in enumerate(own)]).collect()
    assert [tuple(round(v, 6) for v in r) for r in got] == [(0.0, 0.0, 0.75, 0.5), (0.0, 0.0, 0.0, 0.0), (0.0, 0.0, 0.5, -0.111111)]
