"""All queries of the engine, and the SQL that an independent engine answers each by."""

from __future__ import annotations

import re
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import baselines, quality
from .catalog import LINE, RULES, SQL, body_family, clique_rule, colouring_rule, relations, rule_family
from .operators.surface import ORACLES as SURFACE_SQL
from .operators.surface import QUERIES as SURFACE
from .plans import blocks, compile, delta
from .rules import RuleSet, parse_rule
from .sources.tables import SPECS, TID, Database, stored
from .streaming.incremental import ORACLES as STREAM_SQL
from .streaming.incremental import QUERIES as STREAM

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

#: Rules whose plain join compares texts pair by pair; they run with the classifier's blocking only.
BY_BLOCKING = {"dup_doc_near", "interp_near_vec"}
#: Virtual processors of the block-parallel queries.
N = 6


def register(key: str, sql: str | None = None):
    def put(f: Query) -> Query:
        QUERIES[key] = f
        if sql is not None:
            ORACLES[key] = sql
        return f

    return put


def _db(spark: SparkSession, sf_dir: str, *rules: str) -> Database:
    return Database.read(spark, sf_dir, relations(*rules))


def _rule_query(name: str, how) -> Query:
    return lambda spark, sf_dir: how(RULES[name], _db(spark, sf_dir, name))


def _blocks(name: str, **options) -> Query:
    return lambda spark, sf_dir: blocks.detect_blocks([RULES[name]], _db(spark, sf_dir, name), N, **options)[0][name]


for _r in RULES:
    register(f"serial_{_r}", SQL[_r])(_rule_query(_r, compile.detect_native if _r in BY_BLOCKING else compile.detection_query))
    if _r not in BY_BLOCKING:
        register(f"native_{_r}", SQL[_r])(_rule_query(_r, compile.detect_native))
        register(f"blocks_{_r}", SQL[_r])(_blocks(_r))
for _r in ("conf_rank3", "fd_line_part", "conf_open_line", "conf_event_clock"):
    register(f"noskew_{_r}", SQL[_r])(_blocks(_r, skew=False))
    register(f"perrule_{_r}", SQL[_r])(_blocks(_r, shared_shuffle=False))

#: Texts and vectors: cells that the classifier's own blocking rules out are dropped.
for _r in ("dup_doc_near", "interp_near_vec", "dup_vec_close", "dup_customer"):
    register(f"revised_{_r}", SQL[_r])(_blocks(_r, revise=True))
for _r in ("conf_rank3", "conf_event_clock", "conf_open_line"):
    register(f"quantile_{_r}", SQL[_r])(_blocks(_r, form="quantile"))
    register(f"even_{_r}", SQL[_r])(_blocks(_r, deal="even"))
    register(f"joincost_{_r}", SQL[_r])(_blocks(_r, cost=blocks.cost_join))

_NAME_ORDER = "supplier(a), supplier(b), a.s_name < b.s_name, a.s_acctbal <= b.s_acctbal => a.s_nationkey <= b.s_nationkey"


@register("string_ranges", "SELECT CAST(a.s_suppkey AS VARCHAR) AS a, CAST(b.s_suppkey AS VARCHAR) AS b FROM supplier a JOIN supplier b ON a.s_name < b.s_name AND a.s_acctbal <= b.s_acctbal AND a.s_nationkey > b.s_nationkey")
def _string_ranges(spark, sf_dir):
    """Strings that are compared by order are cut by order."""
    rule = parse_rule(_NAME_ORDER, "name_order")
    return blocks.detect_blocks([rule], Database.read(spark, sf_dir, ["supplier"]), N)[0][rule.id]


GROUP = ["dup_part_twin", "mis_cust_orders", "conf_negative_balance", "conf_open_line", "cfd_const", "dup_customer"]


def _long_sql(names) -> str:
    parts = []
    for r in names:
        for v in RULES[r].vars:
            parts.append(f"SELECT '{r}' AS rule_id, '{v}' AS var, '{RULES[r].rel(v)}' AS rel, {v} AS tid FROM ({SQL[r]})")
    return " UNION ALL ".join(parts)


def _group(pick) -> Query:
    def run(spark, sf_dir):
        db = _db(spark, sf_dir, *GROUP)
        chosen = pick(RuleSet([RULES[r] for r in GROUP]), db)
        return blocks.union_long(blocks.detect_blocks(chosen, db, N)[0], chosen)

    return run


register("blocks_all", _long_sql(GROUP))(_group(lambda s, db: s))
register("only_conflict", _long_sql([r for r in GROUP if r.startswith(("conf", "cfd"))]))(_group(lambda s, db: s.only("conflict", db.ids)))
register("only_identity", _long_sql([r for r in GROUP if r.startswith(("dup", "mis"))]))(_group(lambda s, db: s.only("identity", db.ids)))
register("no_models", _long_sql([r for r in GROUP if r != "dup_customer"]))(_group(lambda s, db: s.without_models()))


@register("summary_all", f"WITH v AS ({_long_sql(GROUP)}), t AS (SELECT rule_id, rel, tid, count(*) AS n FROM v GROUP BY ALL) SELECT rule_id, rel, count(*) AS n_tuples, CAST(sum(n) AS BIGINT) AS n_places FROM t GROUP BY ROLLUP (rule_id, rel)")
def _summary(spark, sf_dir):
    return compile.summary(compile.detect_serial([RULES[r] for r in GROUP], _db(spark, sf_dir, *GROUP)))


@register("tuples_all", f"SELECT DISTINCT rel, tid FROM ({_long_sql(GROUP)})")
def _tuples(spark, sf_dir):
    return compile.erroneous_tuples(compile.detect_serial([RULES[r] for r in GROUP], _db(spark, sf_dir, *GROUP)))


for _r in ("conf_rank3", "conf_rank_nation", "fd_doc_source"):
    _v, _w = RULES[_r].vars
    register(f"tuples_{_r}", f"SELECT DISTINCT '{RULES[_r].rel(_v)}' AS rel, tid FROM (SELECT {_v} AS tid FROM ({SQL[_r]}) UNION ALL SELECT {_w} FROM ({SQL[_r]}))")(_rule_query(_r, compile.erroneous_by_semi_join))


@register("order_sweep_event_clock", "SELECT DISTINCT tid FROM (SELECT a AS tid FROM (SELECT CAST(a.event_id AS VARCHAR) AS a, CAST(b.event_id AS VARCHAR) AS b FROM d a, d b WHERE a.event_id < b.event_id AND a.ts > b.ts) UNION ALL SELECT b FROM (SELECT CAST(b.event_id AS VARCHAR) AS b FROM d a, d b WHERE a.event_id < b.event_id AND a.ts > b.ts))".replace("SELECT DISTINCT tid", "WITH d AS (SELECT event_id, CASE WHEN ((event_id * 48271 + 13) % 2147483647) % 1000 < 6 THEN ts - INTERVAL 1 HOUR ELSE ts END AS ts FROM events) SELECT DISTINCT tid", 1))
def _sweep(spark, sf_dir):
    db = Database.read(spark, sf_dir, ["events"])
    dirty = db["events"].withColumn("ts", F.when(quality.h(F.col("event_id"), 13) < 6, F.expr("ts - interval 1 hour")).otherwise(F.col("ts")))
    return compile.order_rule_tuples(dirty, "event_id", "ts")


_FD_SQL = " UNION ALL ".join(f"SELECT {i} AS fd, tid FROM (SELECT DISTINCT {LINE.format('l')} AS tid FROM lineitem l JOIN lineitem m ON l.l_orderkey = m.l_orderkey AND l.l_linenumber = m.l_linenumber WHERE l.{c} <> m.{c})" for i, c in enumerate(("l_partkey", "l_suppkey", "l_shipdate")))


@register("fdgroup_lineitem", _FD_SQL)
def _fds(spark, sf_dir):
    keys = ["l_orderkey", "l_linenumber"]
    return compile.detect_fds(Database.read(spark, sf_dir, ["lineitem"])["lineitem"], [(keys, "l_partkey"), (keys, "l_suppkey"), (keys, "l_shipdate")])


@register("fdgroup_documents", f"SELECT 0 AS fd, tid FROM (SELECT DISTINCT d AS tid FROM ({SQL['fd_doc_source']}))")
def _fd_docs(spark, sf_dir):
    return compile.detect_fds(Database.read(spark, sf_dir, ["documents"])["documents"], [(["text"], "source")])


@register("sql_violations", SQL["conf_open_line"])
def _sql(spark, sf_dir):
    return compile.sql_violations("orders(o), lineitem(l), o.o_orderkey = l.l_orderkey, l.l_linestatus = 'O' => o.o_orderstatus != 'F'", Database.read(spark, sf_dir, ["orders", "lineitem"]))


@register("explain_supplier_pair", "SELECT 'conf_rank_nation' AS rule_id, CAST(a.s_suppkey AS VARCHAR) AS a, CAST(b.s_suppkey AS VARCHAR) AS b, a.s_nationkey AS nation FROM supplier a JOIN supplier b ON a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey AND a.s_acctbal > b.s_acctbal")
def _explain(spark, sf_dir):
    db = _db(spark, sf_dir, "conf_rank_nation")
    out = compile.explain_violations(compile.detection_query(RULES["conf_rank_nation"], db), RULES["conf_rank_nation"], db)
    return out.select("rule_id", "a", "b", F.get_json_object("a_values", "$.s_nationkey").cast("int").alias("nation"))


#: Pairs of texts by their rarest tokens: two sets of that similarity share one of the first |x| - ceil(0.9 |x|) + 1.
_MATCH_SQL = """WITH t AS (SELECT doc_id, list_distinct(string_split(lower(text), ' ')) AS w FROM documents WHERE text IS NOT NULL),
  u AS (SELECT doc_id, len(w) AS n, unnest(w) AS x FROM t), f AS (SELECT x, count(*) AS df FROM u GROUP BY x),
  r AS (SELECT doc_id, n, u.x, row_number() OVER (PARTITION BY doc_id ORDER BY df, u.x) AS k FROM u JOIN f ON u.x = f.x),
  p AS (SELECT doc_id, n, x FROM r WHERE k <= n - ceil(0.9 * n - 1e-9) + 1),
  c AS (SELECT DISTINCT a.doc_id AS a, b.doc_id AS b FROM p a JOIN p b ON a.x = b.x WHERE a.n >= 0.9 * b.n - 1e-9 AND b.n >= 0.9 * a.n - 1e-9)
  SELECT CAST(a AS VARCHAR) AS tid_a, CAST(b AS VARCHAR) AS tid_b FROM c JOIN t d ON d.doc_id = a JOIN t e ON e.doc_id = b
  WHERE len(list_intersect(d.w, e.w)) >= 0.9 * (len(d.w) + len(e.w) - len(list_intersect(d.w, e.w)))"""


@register("match_table_docs", _MATCH_SQL)
def _match(spark, sf_dir):
    docs = Database.read(spark, sf_dir, ["documents"])["documents"]
    return compile.match_table("jaccard", 0.9, docs, "text", docs, "text")


@register("model_textvec")
def _textvec(spark, sf_dir):
    from .functions.models import MODELS

    model = MODELS["textvec"]
    items = Database.read(spark, sf_dir, ["benchmark"])["benchmark"].withColumn("vec", model.encode(F.col("text")))
    a, b = items.select(F.col(TID).alias("a"), F.col("vec").alias("va")), items.select(F.col(TID).alias("b"), F.col("vec").alias("vb"))
    return a.join(b, F.col("a") < F.col("b")).where(model.column(0.9, [F.col("va")], [F.col("vb")])).select("a", "b")


@register("model_link", "SELECT CAST(p.p_partkey AS VARCHAR) AS a, CAST(q.p_partkey AS VARCHAR) AS b FROM part p JOIN part q ON p.p_name = q.p_name AND p.p_partkey < q.p_partkey WHERE (CAST(p.p_brand = q.p_brand AS INT) + CAST(p.p_type = q.p_type AS INT) + CAST(p.p_size = q.p_size AS INT)) / 3.0 >= 0.6")
def _link(spark, sf_dir):
    rule = parse_rule("part(a), part(b), a.p_name = b.p_name, a.p_partkey < b.p_partkey, link[0.6](a.p_brand, a.p_type, a.p_size; b.p_brand, b.p_type, b.p_size) => a.p_partkey = b.p_partkey", "link")
    return compile.detection_query(rule, Database.read(spark, sf_dir, ["part"]))


#: Weights of the frozen pair classifier: agreement of name, nation and segment, then the bias.
FROZEN = ([3.0, 1.0, 1.0], -4.5)


@register("model_logistic", "SELECT CAST(t.c_custkey AS VARCHAR) AS a, CAST(u.c_custkey AS VARCHAR) AS b FROM customer t JOIN customer u ON t.c_mktsegment = u.c_mktsegment AND t.c_custkey < u.c_custkey WHERE 3.0 * CAST((t.c_acctbal > 5000) = (u.c_acctbal > 5000) AS INT) + CAST(t.c_nationkey = u.c_nationkey AS INT) + CAST(t.c_mktsegment = u.c_mktsegment AS INT) - 4.5 >= 0")
def _logistic(spark, sf_dir):
    """A pair classifier with frozen weights, as one expression."""
    from .functions.models import Logistic

    cols = ["rich", "c_nationkey", "c_mktsegment"]
    df = Database.read(spark, sf_dir, ["customer"])["customer"].withColumn("rich", F.col("c_acctbal") > 5000)
    side = lambda p: df.select(F.col(TID).alias(p), F.col("c_custkey").alias(f"{p}_key"), *[F.col(c).alias(f"{p}_{c}") for c in cols])
    pairs = side("a").join(side("b"), (F.col("a_c_mktsegment") == F.col("b_c_mktsegment")) & (F.col("a_key") < F.col("b_key")))
    return pairs.where(Logistic(*FROZEN).column(None, [F.col(f"a_{c}") for c in cols], [F.col(f"b_{c}") for c in cols])).select("a", "b")


@register("model_user", "SELECT CAST(p.p_partkey AS VARCHAR) AS a, CAST(q.p_partkey AS VARCHAR) AS b FROM part p JOIN part q ON p.p_name = q.p_name AND p.p_partkey < q.p_partkey WHERE length(p.p_type) = length(q.p_type)")
def _user_model(spark, sf_dir):
    """A function of the user on the pairs that the other predicates leave, in batches."""
    from .functions.models import UserModel

    parts = Database.read(spark, sf_dir, ["part"])["part"]
    side = lambda p: parts.select(F.col(TID).alias(p), F.col("p_partkey").alias(f"{p}_key"), "p_name", F.col("p_type").alias(f"{p}_type"))
    pairs = side("a").join(side("b"), "p_name").where("a_key < b_key")
    return pairs.where(UserModel(lambda x, y: len(x) == len(y)).column(None, [F.col("a_type")], [F.col("b_type")])).select("a", "b")


@register("update_normalized", f"""WITH d AS (SELECT o_orderkey AS k FROM orders WHERE (({{0}} * 48271 + 19) % 2147483647) % 1000 < 40), p AS (SELECT o_orderkey AS k FROM orders WHERE (({{0}} * 48271 + 423) % 2147483647) % 1000 < 40)
  SELECT 'del' AS op, k AS o_orderkey, o_orderpriority FROM orders JOIN (SELECT k FROM d UNION SELECT k FROM p WHERE k IN (SELECT o_orderkey FROM orders WHERE o_orderpriority <> '9-NONE')) x ON o_orderkey = k
  UNION ALL SELECT 'ins', k, '9-NONE' FROM p WHERE k IN (SELECT o_orderkey FROM orders WHERE o_orderpriority <> '9-NONE')""".replace("{0}", "o_orderkey"))
def _normalized(spark, sf_dir):
    """Deletions (absent keys among them) and insertions over present keys, as the update that has the same effect."""
    orders = Database.read(spark, sf_dir, ["orders"])["orders"].select("o_orderkey", "o_orderpriority")
    gone = orders.where(quality.h(F.col("o_orderkey"), 19) < 40)
    absent = gone.withColumn("o_orderkey", F.col("o_orderkey") + 50_000_000)
    come = orders.where(quality.h(F.col("o_orderkey"), 423) < 40).withColumn("o_orderpriority", F.lit("9-NONE"))
    changes = reduce(DataFrame.unionByName, [gone.withColumn("op", F.lit("del")), absent.withColumn("op", F.lit("del")), come.withColumn("op", F.lit("ins"))])
    return delta.normalize(changes, orders, ["o_orderkey"]).select("op", "o_orderkey", "o_orderpriority")


@register("stats_supplier", "SELECT min(s_acctbal) AS lo, max(s_acctbal) AS hi FROM supplier")
def _stats(spark, sf_dir):
    lo, hi, _ = blocks.attr_stats(Database.read(spark, sf_dir, ["supplier"]), {"supplier": {"s_acctbal"}})[("supplier", "s_acctbal")]
    return spark.createDataFrame([(lo, hi)], "lo double, hi double")


@register("fragments_supplier", "WITH r AS (SELECT min(s_suppkey)::DOUBLE AS lo, max(s_suppkey)::DOUBLE AS hi FROM supplier) SELECT s_suppkey, CAST(greatest(least(ceil((s_suppkey - lo) / (hi - lo) * 5.0), 5), 1) AS INT) AS fragment FROM supplier, r")
def _fragments(spark, sf_dir):
    db = Database.read(spark, sf_dir, ["supplier"])
    lo, hi, _ = blocks.attr_stats(db, {"supplier": {"s_suppkey"}})[("supplier", "s_suppkey")]
    return db["supplier"].select("s_suppkey", blocks.fragment(F.col("s_suppkey").cast("double"), lo, hi, 5).alias("fragment"))


def _report_row(spark, rep: blocks.PlanReport, kind: str) -> DataFrame:
    shipped = rep.shipped.agg(F.sum("tuples").alias("shipped"))
    return shipped.select(F.lit(kind).alias("plan"), F.lit(rep.candidates).alias("candidates"), F.lit(rep.cells).alias("cells"), F.lit(rep.heavy).alias("heavy"), F.lit(rep.blocks).alias("blocks"), F.lit(round(rep.balance, 6)).alias("balance"), "shipped")


@register("plan_costs")
def _plan_costs(spark, sf_dir):
    """Cells, blocks, balance and tuples shipped of the full plan and of both ablations."""
    names = ["conf_rank3", "fd_line_part", "conf_open_line", "conf_ship_date", "conf_rank_nation"]
    db = _db(spark, sf_dir, *names)
    plans = {"full": {}, "no_split": {"skew": False}, "per_rule": {"shared_shuffle": False}, "even_deal": {"deal": "even"}}
    return reduce(DataFrame.unionByName, [_report_row(spark, blocks.detect_blocks([RULES[r] for r in names], db, N, **o)[1], k) for k, o in plans.items()])


# --- updates -------------------------------------------------------------------------------------------------------

_H = "(({0} * 48271 + {1}) % 2147483647) % 1000"
#: Deleted and inserted tuples by relation: key, condition besides the hash, and the values that copies get.
UPDATES = {
    "orders": ("o_orderkey", "true", {"o_orderkey": "o_orderkey + 10000000", "o_orderpriority": "'9-NONE'"}),
    "lineitem": ("l_orderkey", "l_linenumber < 3", {"l_linenumber": "l_linenumber + 20", "l_linestatus": "'O'"}),
    "supplier": ("s_suppkey", "true", {"s_suppkey": "s_suppkey + 10000000", "s_acctbal": "-s_acctbal"}),
    "part": ("p_partkey", "true", {"p_partkey": "p_partkey + 10000000"}),
    "customer": ("c_custkey", "true", {"c_custkey": "c_custkey + 10000000", "c_acctbal": "-c_acctbal"}),
}


def inserted_per_mille(per_mille: int, gamma: float) -> int:
    return per_mille if gamma == float("inf") else round(per_mille * gamma / (1 + gamma))


def update_of(db: Database, rels, per_mille: int = 50, gamma: float = 1.0) -> delta.Update:
    """Deletions and insertions of `per_mille` of the tuples in all; gamma is insertions over deletions."""
    ins, dels = {}, {}
    n_ins = inserted_per_mille(per_mille, gamma)
    for rel in rels:
        if rel not in UPDATES:
            continue
        key, also, values = UPDATES[rel]
        df = db[rel]
        dels[rel] = df.where(F.expr(also) & (quality.h(F.col(key), 19) < per_mille - n_ins))
        made = df.where(F.expr(also) & (quality.h(F.col(key), 423) < n_ins))
        types = dict(df.dtypes)
        made = made.select(*[(F.expr(values[c]) if c in values else F.col(c)).cast(types[c]).alias(c) for c in df.columns])
        ins[rel] = SPECS[rel].prepared(made.drop(TID, *SPECS[rel].derive)).select(*df.columns)
    return delta.Update(db, ins, dels)


def _after(rel: str, gone: int = 25, come: int = 25) -> str:
    key, also, values = UPDATES[rel]
    new = ", ".join(f"{e} AS {c}" for c, e in values.items())
    return f"{rel}_after AS (SELECT * FROM {rel} WHERE NOT ({also} AND {_H.format(key, 19)} < {gone}) UNION ALL SELECT * REPLACE ({new}) FROM {rel} WHERE {also} AND {_H.format(key, 423)} < {come})"


def _renamed(sql: str, rels, suffix: str) -> str:
    for rel in rels:
        sql = re.sub(rf"\b{rel}\b", f"{rel}_{suffix}", sql)
    return sql


def _delta_sql(name: str, kind: str) -> str:
    rels = [r for r in relations(name) if r in UPDATES]
    new, old = _renamed(SQL[name], rels, "after"), SQL[name]
    body = {"plus": f"({new}) EXCEPT ({old})", "minus": f"({old}) EXCEPT ({new})", "maintained": new}[kind]
    return f"WITH {', '.join(_after(r) for r in rels)} {body}"


DELTA_RULES = ["conf_open_line", "conf_ship_date", "mis_cust_orders", "conf_rank_nation", "dup_part_twin", "conf_negative_balance", "mis_supplier_pair", "fd_line_part"]


def _delta(name: str, kind: int, form: str) -> Query:
    def run(spark, sf_dir):
        db = _db(spark, sf_dir, name)
        up = update_of(db, relations(name))
        if form == "blocks":
            return delta.delta_blocks([RULES[name]], up, N)[kind][name]
        if form == "store":
            return delta.removed_from_store(compile.detection_query(RULES[name], db), RULES[name], up.dels)
        return delta.delta_serial(RULES[name], up, form)[kind]

    return run


for _r in DELTA_RULES:
    for _k, _kind in enumerate(("plus", "minus")):
        register(f"{_kind}_telescoped_{_r}", _delta_sql(_r, _kind))(_delta(_r, _k, "telescoped"))
        register(f"{_kind}_seeded_{_r}", _delta_sql(_r, _kind))(_delta(_r, _k, "seeded"))
        register(f"{_kind}_blocks_{_r}", _delta_sql(_r, _kind))(_delta(_r, _k, "blocks"))
    register(f"minus_store_{_r}", _delta_sql(_r, "minus"))(_delta(_r, 1, "store"))
for _r in ("conf_open_line", "conf_rank_nation", "mis_cust_orders"):
    for _k, _kind in enumerate(("plus", "minus")):
        register(f"{_kind}_composite_{_r}", _delta_sql(_r, _kind))(_delta(_r, _k, "composite"))


def _delta_variant(name: str, **options) -> Query:
    def run(spark, sf_dir):
        return delta.delta_blocks([RULES[name]], update_of(_db(spark, sf_dir, name), relations(name)), N, **options)[0][name]

    return run


register("plus_noskew_conf_rank_nation", _delta_sql("conf_rank_nation", "plus"))(_delta_variant("conf_rank_nation", skew=False))
register("plus_perrule_conf_open_line", _delta_sql("conf_open_line", "plus"))(_delta_variant("conf_open_line", shared_shuffle=False))


def _maintained(name: str) -> Query:
    def run(spark, sf_dir):
        db = _db(spark, sf_dir, name)
        plus, minus = delta.delta_serial(RULES[name], update_of(db, relations(name)))
        return delta.maintain(compile.detection_query(RULES[name], db), plus, minus)

    return run


for _r in ("conf_open_line", "conf_rank_nation", "conf_negative_balance"):
    register(f"maintained_{_r}", _delta_sql(_r, "maintained"))(_maintained(_r))


_AFFECTED_SQL = f"""WITH o_hit AS (SELECT o_orderkey FROM orders WHERE {_H.format('o_orderkey', 19)} < 1 UNION SELECT o_orderkey + 10000000 FROM orders WHERE {_H.format('o_orderkey', 423)} < 1),
  l_hit AS (SELECT l_orderkey FROM lineitem WHERE l_linenumber < 3 AND ({_H.format('l_orderkey', 19)} < 1 OR {_H.format('l_orderkey', 423)} < 1))
  SELECT * FROM (SELECT 'lineitem' AS rel, count(DISTINCT {LINE.format('l')}) AS n FROM lineitem l WHERE l.l_orderkey IN (SELECT * FROM o_hit)
  UNION ALL SELECT 'orders', count(*) FROM orders o WHERE o.o_orderkey IN (SELECT * FROM l_hit)) WHERE n > 0"""


@register("affected_open_line", _AFFECTED_SQL)
def _affected(spark, sf_dir):
    db = _db(spark, sf_dir, "conf_open_line")
    found = delta.affected(RULES["conf_open_line"], update_of(db, ["orders", "lineitem"], 2))
    return found.groupBy("rel").agg(F.count(F.lit(1)).alias("n"))


# --- noise and accuracy --------------------------------------------------------------------------------------------

#: Rules of the accuracy runs: next to none of their violations are in the clean data.
ACCURACY_RULES = RuleSet(
    [
        parse_rule("customer(t), customer(u), t.c_nationkey = u.c_nationkey, t.c_mktsegment = u.c_mktsegment, edit[0](t.c_name, u.c_name) => t.c_custkey = u.c_custkey", "acc_dup"),
        parse_rule("orders(o) => o.o_orderstatus <= 'P'", "acc_status"),
        parse_rule("customer(t) => t.c_acctbal >= -2000.0", "acc_balance"),
        parse_rule("part(p) => p.p_size <= 60", "acc_size"),
        parse_rule("part(p), part(q), p.key_thousand = q.key_thousand, p.p_partkey < q.p_partkey => p.p_retailprice <= q.p_retailprice", "acc_price"),
    ]
)
DIRTY = ["customer", "orders", "part"]


def _dirty_sql() -> str:
    hit = lambda c: f"{_H.format(c.key, c.salt)} < {c.per_mille}"
    out = []
    for rel in DIRTY:
        new = ", ".join(f"CASE WHEN {hit(c)} THEN {c.value} ELSE {c.col} END AS {c.col}" for c in quality.CHANGES if c.rel == rel)
        base = f"SELECT * REPLACE ({new}) FROM {rel}"
        if rel in quality.COPIES:
            key, salt, per, shift = quality.COPIES[rel]
            base = f"SELECT * FROM ({base}) UNION ALL SELECT * REPLACE ({key} + {shift} AS {key}) FROM ({base}) WHERE {_H.format(key, salt)} < {per}"
        out.append(f"{rel}_dirty AS ({base})")
    cells = " UNION ALL ".join(f"SELECT '{c.rel}' AS rel, CAST({c.key} AS VARCHAR) AS tid, '{c.col}' AS col, 'injected' AS origin FROM {c.rel} WHERE {hit(c)}" for c in quality.CHANGES)
    pairs = " UNION ALL ".join(f"SELECT '{r}' AS rel, CAST({k} AS VARCHAR) AS tid_a, CAST({k} + {sh} AS VARCHAR) AS tid_b FROM {r} WHERE {_H.format(k, sa)} < {pm}" for r, (k, sa, pm, sh) in quality.COPIES.items())
    return f"{', '.join(out)}, cells AS ({cells}), pairs AS ({pairs})"


_FOUND = {
    "acc_dup": "SELECT 'customer' AS rel, CAST(t.c_custkey AS VARCHAR) AS tid FROM customer_dirty t JOIN customer_dirty u ON t.c_nationkey = u.c_nationkey AND t.c_mktsegment = u.c_mktsegment AND t.c_name = u.c_name AND t.c_custkey <> u.c_custkey",
    "acc_status": "SELECT 'orders', CAST(o_orderkey AS VARCHAR) FROM orders_dirty WHERE o_orderstatus > 'P'",
    "acc_balance": "SELECT 'customer', CAST(c_custkey AS VARCHAR) FROM customer_dirty WHERE c_acctbal < -2000",
    "acc_size": "SELECT 'part', CAST(p_partkey AS VARCHAR) FROM part_dirty WHERE p_size > 60",
    "acc_price": "SELECT 'part', unnest([CAST(p.p_partkey AS VARCHAR), CAST(q.p_partkey AS VARCHAR)]) FROM part_dirty p JOIN part_dirty q ON p.p_partkey // 1000 = q.p_partkey // 1000 AND p.p_partkey < q.p_partkey AND p.p_retailprice > q.p_retailprice",
}


def _accuracy_sql(names) -> str:
    found = " UNION ".join(f"SELECT * FROM ({_FOUND[n]}) AS x(rel, tid)" for n in names)
    return f"""WITH {_dirty_sql()}, found AS ({found}),
      truth AS (SELECT rel, tid FROM cells UNION SELECT rel, tid_a FROM pairs UNION SELECT rel, tid_b FROM pairs),
      n AS (SELECT (SELECT count(*) FROM found) AS found, (SELECT count(*) FROM truth) AS "true", (SELECT count(*) FROM found JOIN truth USING (rel, tid)) AS hits),
      r AS (SELECT *, CASE WHEN found > 0 THEN hits / found ELSE 0 END AS p, CASE WHEN "true" > 0 THEN hits / "true" ELSE 0 END AS r FROM n)
      SELECT found, "true", hits, round(p, 6) AS precision, round(r, 6) AS recall, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) AS f_measure FROM r"""


def _dirty(spark, sf_dir):
    return quality.inject(Database.read(spark, sf_dir, DIRTY))


register("truth_cells", f"WITH {_dirty_sql()} SELECT rel, tid, col, origin FROM cells")(lambda s, d: _dirty(s, d)[1])
register("truth_pairs", f"WITH {_dirty_sql()} SELECT rel, tid_a, tid_b FROM pairs")(lambda s, d: _dirty(s, d)[2])
register("dirty_part", f"WITH {_dirty_sql()} SELECT p_partkey, p_size, p_retailprice FROM part_dirty")(lambda s, d: _dirty(s, d)[0]["part"].select("p_partkey", "p_size", "p_retailprice"))


def _accuracy(found) -> Query:
    def run(spark, sf_dir):
        db, cells, pairs = _dirty(spark, sf_dir)
        return quality.accuracy(found(db, cells, pairs), quality.truth_tuples(cells, pairs))

    return run


def _found(pick):
    return lambda db, cells, pairs: compile.erroneous_tuples(compile.detect_serial(pick(ACCURACY_RULES, db), db))


_ALL = list(_FOUND)
register("accuracy_full", _accuracy_sql(_ALL))(_accuracy(_found(lambda s, db: s)))
register("accuracy_conflict_only", _accuracy_sql(_ALL[1:]))(_accuracy(_found(lambda s, db: s.only("conflict", db.ids))))
register("accuracy_identity_only", _accuracy_sql(_ALL[:1]))(_accuracy(_found(lambda s, db: s.only("identity", db.ids))))
register("accuracy_no_models", _accuracy_sql(_ALL[1:]))(_accuracy(_found(lambda s, db: s.without_models())))
register("accuracy_no_models_drop_predicate")(_accuracy(_found(lambda s, db: s.without_models("drop_predicate"))))
register("accuracy_denial_constraints", _accuracy_sql(_ALL[1:]))(_accuracy(lambda db, c, p: baselines.denial_constraints(ACCURACY_RULES, db)))
register("accuracy_md_cfd", _accuracy_sql(_ALL[:4]))(_accuracy(lambda db, c, p: baselines.md_and_cfd(ACCURACY_RULES, db)))
_NEGATIVE = parse_rule("customer(t), customer(u), t.c_nationkey = u.c_nationkey, t.c_mktsegment = u.c_mktsegment, t.c_acctbal < u.c_acctbal => t.c_custkey = u.c_custkey", "negative")
register("accuracy_match_negative")(_accuracy(lambda db, c, p: baselines.match_with_negative(ACCURACY_RULES.rules[0], _NEGATIVE, db)))
register("accuracy_statistical")(_accuracy(lambda db, c, p: baselines.statistical(db, "orders", "o_orderstatus", "o_orderpriority", 5)))
register("accuracy_learned_matcher")(_accuracy(lambda db, c, p: baselines.learned_matcher(db, "customer", ["c_nationkey", "c_mktsegment"], ["c_name", "c_acctbal"], p)))
register("accuracy_statistical_rules")(_accuracy(lambda db, c, p: baselines.statistical_rules(ACCURACY_RULES, db)))
register("accuracy_summary_matcher")(_accuracy(lambda db, c, p: baselines.learned_matcher(db, "customer", ["c_nationkey", "c_mktsegment"], ["c_name", "c_acctbal"], p, by="summary")))
register("accuracy_learned_cells")(_accuracy(lambda db, c, p: baselines.learned_cells(db, "orders", "o_orderkey", "o_orderstatus", ["o_orderpriority"], c).unionByName(baselines.learned_cells(db, "part", "p_partkey", "p_size", ["p_brand"], c))))
register("accuracy_ensemble")(_accuracy(lambda db, c, p: reduce(DataFrame.unionByName, [baselines.ensemble(db, rel, [x.col for x in quality.CHANGES if x.rel == rel], c) for rel in DIRTY])))
register("chi_square_orders", "WITH c AS (SELECT o_orderstatus AS x, o_orderpriority AS y, count(*) AS n FROM orders GROUP BY ALL), a AS (SELECT x, sum(n) AS nx FROM c GROUP BY x), b AS (SELECT y, sum(n) AS ny FROM c GROUP BY y), t AS (SELECT sum(n) AS t FROM c) SELECT round(sum((coalesce(n, 0) - nx * ny / t) ** 2 / (nx * ny / t)), 6) AS chi2 FROM a CROSS JOIN b CROSS JOIN t LEFT JOIN c ON c.x = a.x AND c.y = b.y")(lambda s, d: baselines.chi_square(Database.read(s, d, ["orders"]), "orders", "o_orderstatus", "o_orderpriority"))


#: Errors that the text tables hold already (texts stored twice) and injected ones (languages and qualities that are changed).
TEXT_RULES = RuleSet(
    [
        parse_rule("documents(d), documents(e), d.text = e.text => d.doc_id = e.doc_id", "text_copy"),
        parse_rule("documents(d), documents(e), d.text = e.text => d.lang = e.lang", "text_lang"),
        parse_rule("documents(d), documents(e), d.source = e.source, jaccard[0.8](d.text, e.text) => d.doc_id = e.doc_id", "text_near"),
        parse_rule("documents(d) => d.lang != 'xx'", "text_code"),
    ]
)
_TEXT_FOUND = {
    "copy": "SELECT DISTINCT CAST(d.doc_id AS VARCHAR) AS tid FROM dirty d JOIN dirty e ON d.text = e.text AND d.doc_id <> e.doc_id",
    "code": "SELECT CAST(doc_id AS VARCHAR) FROM dirty WHERE lang = 'xx'",
    "near": "SELECT CAST(d.doc_id AS VARCHAR) FROM w d JOIN w e ON d.source = e.source AND d.doc_id <> e.doc_id AND len(d.w) >= 0.8 * len(e.w) AND len(e.w) >= 0.8 * len(d.w) WHERE len(list_intersect(d.w, e.w)) >= 0.8 * len(list_distinct(list_concat(d.w, e.w)))",
}


def _text_accuracy_sql(parts) -> str:
    found = " UNION ".join(f"({_TEXT_FOUND[x]})" for x in parts)
    return f"""WITH dirty AS (SELECT * REPLACE (CASE WHEN {_H.format('doc_id', 900)} < 6 THEN 'xx' ELSE lang END AS lang) FROM documents),
      w AS (SELECT doc_id, source, list_distinct(string_split(lower(text), ' ')) AS w FROM dirty),
      truth AS (SELECT DISTINCT 'natural' AS origin, CAST(d.doc_id AS VARCHAR) AS tid FROM documents d JOIN documents e ON d.text = e.text AND d.doc_id <> e.doc_id
        UNION ALL SELECT 'injected', CAST(doc_id AS VARCHAR) FROM documents WHERE {_H.format('doc_id', 900)} < 6),
      found AS (SELECT DISTINCT tid FROM ({found}) AS f(tid)), o AS (SELECT DISTINCT origin FROM truth),
      n AS (SELECT origin, (SELECT count(*) FROM truth t WHERE t.origin = o.origin) AS "true",
        (SELECT count(*) FROM found f JOIN truth t ON f.tid = t.tid AND t.origin = o.origin) AS hits,
        (SELECT count(*) FROM found f WHERE f.tid NOT IN (SELECT tid FROM truth) OR f.tid IN (SELECT tid FROM truth t WHERE t.origin = o.origin)) AS found FROM o),
      r AS (SELECT *, CASE WHEN found > 0 THEN hits / found ELSE 0 END AS p, CASE WHEN "true" > 0 THEN hits / "true" ELSE 0 END AS r FROM n)
      SELECT origin, found, "true", hits, round(p, 6) AS precision, round(r, 6) AS recall, round(CASE WHEN p + r > 0 THEN 2 * p * r / (p + r) ELSE 0 END, 6) AS f_measure FROM r"""


def _text_accuracy(pick) -> Query:
    """Accuracy on the text tables, apart for errors that were there and injected ones."""

    def run(spark, sf_dir):
        clean = Database.read(spark, sf_dir, ["documents"])
        hit = quality.h(F.col("doc_id"), 900) < 6
        db = clean.replaced(documents=clean["documents"].withColumn("lang", F.when(hit, F.lit("xx")).otherwise(F.col("lang"))))
        natural = compile.erroneous_tuples(long_of(TEXT_RULES.rules[0], clean)).select("rel", "tid", F.lit("natural").alias("origin"))
        injected = clean["documents"].where(hit).select(F.lit("documents").alias("rel"), F.col(TID).alias("tid"), F.lit("injected").alias("origin"))
        found = reduce(DataFrame.unionByName, [long_of(r, db) for r in pick(TEXT_RULES, db)])
        return quality.accuracy_by_origin(compile.erroneous_tuples(found), natural.unionByName(injected))

    return run


def long_of(rule, db: Database) -> DataFrame:
    return compile.long_form(compile.detect_native(rule, db), rule)


register("origin_full", _text_accuracy_sql(["copy", "code", "near"]))(_text_accuracy(lambda s, db: s))
register("origin_no_models", _text_accuracy_sql(["copy", "code"]))(_text_accuracy(lambda s, db: s.without_models()))
register("origin_identity_only", _text_accuracy_sql(["copy", "near"]))(_text_accuracy(lambda s, db: s.only("identity", db.ids)))


# --- workloads -----------------------------------------------------------------------------------------------------


def _rule_sql(rule) -> str:
    """Number of violations of a rule without classifiers, as SQL over the plain tables."""
    def lit(x):
        return f"'{x}'" if isinstance(x, str) else repr(x)

    conds = []
    for p in rule.conflict_condition:
        conds.append(f"{p.var}.{p.attr} {p.op} {lit(p.const)}" if hasattr(p, "const") else f"{p.v1}.{p.a1} {p.op} {p.v2}.{p.a2}")
    return f"SELECT '{rule.id}' AS rule_id, count(*) AS n FROM {', '.join(f'{a.rel} {a.var}' for a in rule.atoms)} WHERE {' AND '.join(conds)}"


def _family_count(k: int) -> Query:
    return lambda spark, sf_dir: compile.violation_counts(rule_family(k), Database.read(spark, sf_dir, ["lineitem", "orders", "customer", "part", "supplier", "nation"]))


for _k in (20, 40, 60, 80, 100):
    register(f"w_rules_{_k}", " UNION ALL ".join(_rule_sql(r) for r in rule_family(_k)))(_family_count(_k))


def _delta_size_sql(name: str, per_mille: int, gamma: float) -> str:
    rels = [r for r in relations(name) if r in UPDATES]
    n_ins = inserted_per_mille(per_mille, gamma)
    new, old = _renamed(SQL[name], rels, "after"), SQL[name]
    after = ", ".join(_after(r, per_mille - n_ins, n_ins) for r in rels)
    return f"WITH {after}, new AS ({new}), old AS ({old}) SELECT (SELECT count(*) FROM (SELECT * FROM new EXCEPT SELECT * FROM old)) AS added, (SELECT count(*) FROM (SELECT * FROM old EXCEPT SELECT * FROM new)) AS removed"


def _delta_size(name: str, per_mille: int, gamma: float = 1.0) -> Query:
    """Violations that an update of a share of the tuples adds and removes, from the stored violations of the old data."""

    def run(spark, sf_dir):
        db = _db(spark, sf_dir, name)
        up = update_of(db, relations(name), per_mille, gamma).stored()
        plus, minus = delta.delta_serial(RULES[name], up, vio=stored(compile.detection_query(RULES[name], db)))
        one = lambda df, c: df.agg(F.count(F.lit(1)).alias(c))
        return one(plus, "added").join(one(minus, "removed"), F.lit(True))

    return run


for _x in (1, 10, 50, 150, 250, 350, 450):
    register(f"w_delta_{_x}", _delta_size_sql("conf_open_line", _x, 1.0))(_delta_size("conf_open_line", _x))
for _tag, _gamma in (("none", 0.0), ("half", 0.5), ("two", 2.0), ("only", float("inf"))):
    register(f"w_inserted_{_tag}", _delta_size_sql("conf_open_line", 50, _gamma))(_delta_size("conf_open_line", 50, _gamma))


@register("w_processors")
def _processors(spark, sf_dir):
    """Blocks, largest over mean load and tuples sent, from 1 to 20 processors, with all rules in one exchange a relation."""
    names = ["conf_open_line", "mis_cust_orders", "conf_rank_nation"]
    db = _db(spark, sf_dir, *names)
    ranges = blocks.Ranges.of([RULES[r] for r in names], db)
    parts = []
    for n in (1, 4, 8, 12, 16, 20):
        rules = [RULES[r] for r in names]
        report = blocks.run_blocks(rules, db, {a.rel: db[a.rel] for r in rules for a in r.atoms}, n, True, True, blocks.cost_product, ranges=ranges)[1]
        parts.append(_report_row(spark, report, str(n)))
    return reduce(DataFrame.unionByName, parts)


@register("detector_open_line", _delta_sql("conf_open_line", "maintained"))
def _detector(spark, sf_dir):
    """Violations that a detector keeps, after an update has been taken over."""
    db = _db(spark, sf_dir, "conf_open_line")
    detector = delta.Detector([RULES["conf_open_line"]], db, N)
    up = update_of(db, ["orders", "lineitem"])
    detector.apply(up.ins, up.dels)
    return detector.violations["conf_open_line"]


for _x in (1, 2, 3, 4):
    _joins = ["lineitem l", "JOIN orders o ON l.l_orderkey = o.o_orderkey", "JOIN customer c ON o.o_custkey = c.c_custkey", "JOIN nation n ON c.c_nationkey = n.n_nationkey"][:_x]
    register(f"w_body_{_x}", f"SELECT count(*) AS n FROM {' '.join(_joins)} WHERE l.l_linestatus = 'O' AND l.l_returnflag = 'R'")(lambda s, d, x=_x: compile.detection_query(body_family(x), Database.read(s, d, ["lineitem", "orders", "customer", "nation"])).agg(F.count(F.lit(1)).alias("n")))
for _share in (20, 40, 60, 80, 100):
    register(f"w_size_{_share}", f"SELECT count(*) AS n FROM orders o JOIN lineitem l ON o.o_orderkey = l.l_orderkey WHERE {_H.format('o.o_orderkey', 5)} < {_share * 10} AND l.l_linestatus = 'O' AND o.o_orderstatus = 'F'")(
        lambda s, d, sh=_share: (lambda db: compile.detection_query(RULES["conf_open_line"], db.replaced(orders=db["orders"].where(quality.h(F.col("o_orderkey"), 5) < sh * 10))).agg(F.count(F.lit(1)).alias("n")))(Database.read(s, d, ["orders", "lineitem"]))
    )
_CASE = ("conf_open_line", "mis_supplier_pair", "conf_bench_leak")
register("w_case_study", " UNION ALL ".join(f"SELECT '{r}' AS rule_id, count(*) AS n FROM ({SQL[r]})" for r in _CASE))(
    lambda s, d: reduce(DataFrame.unionByName, [compile.detect_native(RULES[r], _db(s, d, r)).agg(F.count(F.lit(1)).alias("n")).select(F.lit(r).alias("rule_id"), "n") for r in _CASE])
)


@register("w_periodic", "WITH o AS (SELECT *, ntile(20) OVER (ORDER BY o_orderdate, o_orderkey) AS t FROM orders), old AS (SELECT count(*) AS n FROM o JOIN lineitem l ON o.o_orderkey = l.l_orderkey WHERE l.l_linestatus = 'O' AND o.o_orderstatus = 'F' AND t = 1), new AS (SELECT count(*) AS n FROM o JOIN lineitem l ON o.o_orderkey = l.l_orderkey WHERE l.l_linestatus = 'O' AND o.o_orderstatus = 'F' AND t = 20) SELECT old.n AS removed, new.n AS added FROM old, new")
def _periodic(spark, sf_dir):
    """The newest twentieth of the orders comes, the oldest one goes."""
    from pyspark.sql.window import Window

    db = Database.read(spark, sf_dir, ["orders", "lineitem"])
    nth = db["orders"].withColumn("_t", F.ntile(20).over(Window.orderBy("o_orderdate", "o_orderkey")))
    part = lambda cond: nth.where(cond).drop("_t")
    up = delta.Update(db.replaced(orders=part("_t < 20")), {"orders": part("_t = 20")}, {"orders": part("_t = 1")})
    plus, minus = delta.delta_serial(RULES["conf_open_line"], up)
    return minus.agg(F.count(F.lit(1)).alias("removed")).join(plus.agg(F.count(F.lit(1)).alias("added")), F.lit(True))


@register("clique3", "WITH e AS (SELECT DISTINCT n_nationkey AS src, n_regionkey + 100 AS dst FROM nation UNION SELECT 0, 5 UNION SELECT 5, 100 UNION SELECT 0, 100), u AS (SELECT src, dst FROM e UNION SELECT dst, src FROM e) SELECT count(*) AS n FROM u a JOIN u b ON a.src = b.src JOIN u c ON c.src = a.dst AND c.dst = b.dst WHERE a.src < a.dst")
def _clique(spark, sf_dir):
    nation = spark.read.parquet(f"{sf_dir}/nation.parquet")
    e = nation.select(F.col("n_nationkey").cast("int").alias("src"), (F.col("n_regionkey") + 100).cast("int").alias("dst")).union(spark.createDataFrame([(0, 5), (5, 100), (0, 100)], "src int, dst int")).distinct()
    both = e.union(e.select("dst", "src")).distinct().withColumn(TID, F.concat_ws("-", "src", "dst"))
    return compile.detection_query(clique_rule(3), Database({"edges": both}, {})).agg(F.count(F.lit(1)).alias("n"))


@register("colour_c5", "SELECT true AS colourable")
def _colour(spark, sf_dir):
    """A ring of five is three-colourable: an update of six tuples to an empty relation brings a violation."""
    pairs = spark.createDataFrame([(f"{a}{b}", a, b) for a in range(3) for b in range(3) if a != b], f"{TID} string, a int, b int")
    rule = colouring_rule([(i, (i + 1) % 5) for i in range(5)])
    plus = delta.contributed(rule, Database({"pairs": pairs.limit(0)}, {}), {"pairs": pairs})
    return plus.agg((F.count(F.lit(1)) > 0).alias("colourable"))


QUERIES |= SURFACE | STREAM
ORACLES |= SURFACE_SQL | STREAM_SQL
