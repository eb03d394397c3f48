"""The rule catalog on the given tables, with the SQL that an independent engine answers them by."""

from __future__ import annotations

from .rules import Rule, RuleSet, parse_rule

RULES_TEXT = {
    "dup_part_twin": "part(p), part(q), p.p_name = q.p_name, p.p_brand = q.p_brand, p.p_type = q.p_type, p.p_size = q.p_size => p.p_partkey = q.p_partkey",
    "dup_doc_exact": "documents(d), documents(e), d.text = e.text => d.doc_id = e.doc_id",
    "dup_doc_near": "documents(d), documents(e), d.lang = e.lang, jaccard[0.8](d.text, e.text) => d.doc_id = e.doc_id",
    "dup_vec_close": "embeddings(v), embeddings(w), v.label = w.label, cosine[0.4](v.embedding, w.embedding) => v.vec_id = w.vec_id",
    "dup_customer": "customer(t), customer(u), t.c_nationkey = u.c_nationkey, t.c_mktsegment = u.c_mktsegment, edit[1](t.c_name, u.c_name) => t.c_custkey = u.c_custkey",
    "mis_cust_orders": "customer(t), customer(u), orders(r), orders(s), t.c_custkey = r.o_custkey, u.c_custkey = s.o_custkey, r.o_orderdate = s.o_orderdate, r.o_orderpriority != s.o_orderpriority => t.c_custkey != u.c_custkey",
    "mis_cust_events": "customer(t), customer(u), events(r), events(s), t.c_custkey = r.user_id, u.c_custkey = s.user_id, r.ts_hour = s.ts_hour, r.event_type != s.event_type => t.c_custkey != u.c_custkey",
    "mis_supplier_pair": "orders(a), orders(b), lineitem(l), lineitem(m), a.o_orderkey = l.l_orderkey, b.o_orderkey = m.l_orderkey, l.l_suppkey = 3, m.l_suppkey = 7 => a.o_custkey != b.o_custkey",
    "conf_negative_balance": "customer(t) => t.c_acctbal >= 0",
    "conf_ship_date": "orders(o), lineitem(l), o.o_orderkey = l.l_orderkey => o.o_orderdate <= l.l_shipdate",
    "conf_open_line": "orders(o), lineitem(l), o.o_orderkey = l.l_orderkey, l.l_linestatus = 'O' => o.o_orderstatus != 'F'",
    "conf_rank3": "supplier(a), supplier(b), a.s_suppkey <= b.s_suppkey, a.s_acctbal >= b.s_acctbal => a.s_nationkey >= b.s_nationkey",
    "conf_rank_nation": "supplier(a), supplier(b), a.s_nationkey = b.s_nationkey, a.s_suppkey < b.s_suppkey => a.s_acctbal <= b.s_acctbal",
    "conf_event_clock": "events(a), events(b), a.event_id < b.event_id => a.ts <= b.ts",
    "conf_price_order": "part(p), part(q), p.key_thousand = q.key_thousand, p.p_partkey < q.p_partkey => p.p_retailprice < q.p_retailprice",
    "fd_nation_region": "nation(a), nation(b), a.n_name = b.n_name => a.n_regionkey = b.n_regionkey",
    "fd_line_part": "lineitem(l), lineitem(m), l.l_orderkey = m.l_orderkey, l.l_linenumber = m.l_linenumber => l.l_partkey = m.l_partkey",
    "fd_doc_source": "documents(d), documents(e), d.text = e.text => d.source = e.source",
    "cfd_const": "orders(o), o.o_orderpriority = '1-URGENT' => o.o_orderstatus != 'P'",
    "conf_label_copy": "documents(d), documents(e), labels(x), labels(y), d.text = e.text, d.doc_id = x.doc_id, e.doc_id = y.doc_id => x.quality = y.quality",
    "conf_turn_roles": "conversations(a), conversations(b), a.conv_id = b.conv_id, a.next_turn = b.turn => a.role != b.role",
    "conf_page_lang": "pages(p) => p.url_lang = p.html_lang",
    "conf_signup_first": "events(a), events(b), a.user_id = b.user_id, a.event_type = 'signup', b.event_type = 'purchase' => a.ts <= b.ts",
    "conf_bench_leak": "documents(d), benchmark(b), labels(x), d.doc_id = x.doc_id, contains(d.text, b.text) => x.quality = 1",
    "interp_near_vec": "documents(d), documents(e), embeddings(v), embeddings(w), d.doc_id = v.vec_id, e.doc_id = w.vec_id, d.lang = e.lang, d.doc_id < e.doc_id, cosine[0.4](v.embedding, w.embedding) => jaccard[0.8](d.text, e.text)",
}
RULES: dict[str, Rule] = {k: parse_rule(t, k) for k, t in RULES_TEXT.items()}

_T = "CAST({}.{} AS VARCHAR) AS {}"
LINE = "concat_ws('|', {0}.l_orderkey, {0}.l_linenumber, {0}.l_partkey, CAST(round(100 * {0}.l_extendedprice) AS BIGINT))"
_JACCARD = "len(list_intersect({0}, {1})) >= 0.8 * len(list_distinct(list_concat({0}, {1})))"


def _pair(rel: str, key: str, a: str, b: str, where: str) -> str:
    return f"SELECT {_T.format(a, key, a)}, {_T.format(b, key, b)} FROM {rel} {a}, {rel} {b} WHERE {where}"


SQL: dict[str, str] = {
    "dup_part_twin": _pair("part", "p_partkey", "p", "q", "p.p_name = q.p_name AND p.p_brand = q.p_brand AND p.p_type = q.p_type AND p.p_size = q.p_size AND p.p_partkey <> q.p_partkey"),
    "dup_doc_exact": _pair("documents", "doc_id", "d", "e", "d.text = e.text AND d.doc_id <> e.doc_id"),
    "dup_doc_near": "WITH t AS (SELECT doc_id, lang, list_distinct(string_split(lower(text), ' ')) AS w FROM documents) "
    + _pair("t", "doc_id", "d", "e", f"d.lang = e.lang AND {_JACCARD.format('d.w', 'e.w')} AND d.doc_id <> e.doc_id"),
    "dup_vec_close": _pair("embeddings", "vec_id", "v", "w", "v.label = w.label AND list_cosine_similarity(v.embedding::DOUBLE[], w.embedding::DOUBLE[]) >= 0.4 AND v.vec_id <> w.vec_id"),
    "dup_customer": _pair("customer", "c_custkey", "t", "u", "t.c_nationkey = u.c_nationkey AND t.c_mktsegment = u.c_mktsegment AND levenshtein(t.c_name, u.c_name) <= 1 AND t.c_custkey <> u.c_custkey"),
    "mis_cust_orders": "SELECT CAST(t.c_custkey AS VARCHAR) AS t, CAST(u.c_custkey AS VARCHAR) AS u, CAST(r.o_orderkey AS VARCHAR) AS r, CAST(s.o_orderkey AS VARCHAR) AS s FROM customer t JOIN orders r ON t.c_custkey = r.o_custkey JOIN orders s ON r.o_orderdate = s.o_orderdate AND r.o_orderpriority <> s.o_orderpriority JOIN customer u ON u.c_custkey = s.o_custkey WHERE t.c_custkey = u.c_custkey",
    "mis_cust_events": "SELECT CAST(t.c_custkey AS VARCHAR) AS t, CAST(t.c_custkey AS VARCHAR) AS u, CAST(r.event_id AS VARCHAR) AS r, CAST(s.event_id AS VARCHAR) AS s FROM customer t JOIN events r ON t.c_custkey = r.user_id JOIN events s ON s.user_id = t.c_custkey WHERE date_trunc('hour', r.ts) = date_trunc('hour', s.ts) AND r.event_type <> s.event_type",
    "mis_supplier_pair": f"SELECT CAST(a.o_orderkey AS VARCHAR) AS a, CAST(b.o_orderkey AS VARCHAR) AS b, {LINE.format('l')} AS l, {LINE.format('m')} AS m FROM orders a JOIN lineitem l ON a.o_orderkey = l.l_orderkey AND l.l_suppkey = 3 JOIN orders b ON a.o_custkey = b.o_custkey JOIN lineitem m ON b.o_orderkey = m.l_orderkey AND m.l_suppkey = 7",
    "conf_negative_balance": "SELECT CAST(c_custkey AS VARCHAR) AS t FROM customer WHERE c_acctbal < 0",
    "conf_ship_date": f"SELECT CAST(o.o_orderkey AS VARCHAR) AS o, {LINE.format('l')} AS l FROM orders o JOIN lineitem l ON o.o_orderkey = l.l_orderkey WHERE o.o_orderdate > l.l_shipdate",
    "conf_open_line": f"SELECT CAST(o.o_orderkey AS VARCHAR) AS o, {LINE.format('l')} AS l FROM orders o JOIN lineitem l ON o.o_orderkey = l.l_orderkey WHERE l.l_linestatus = 'O' AND o.o_orderstatus = 'F'",
    "conf_rank3": _pair("supplier", "s_suppkey", "a", "b", "a.s_suppkey <= b.s_suppkey AND a.s_acctbal >= b.s_acctbal AND a.s_nationkey < b.s_nationkey"),
    "conf_rank_nation": _pair("supplier", "s_suppkey", "a", "b", "a.s_nationkey = b.s_nationkey AND a.s_suppkey < b.s_suppkey AND a.s_acctbal > b.s_acctbal"),
    "conf_event_clock": _pair("events", "event_id", "a", "b", "a.event_id < b.event_id AND a.ts > b.ts"),
    "conf_price_order": _pair("part", "p_partkey", "p", "q", "p.p_partkey // 1000 = q.p_partkey // 1000 AND p.p_partkey < q.p_partkey AND p.p_retailprice >= q.p_retailprice"),
    "fd_nation_region": _pair("nation", "n_nationkey", "a", "b", "a.n_name = b.n_name AND a.n_regionkey <> b.n_regionkey"),
    "fd_line_part": f"SELECT {LINE.format('l')} AS l, {LINE.format('m')} AS m FROM lineitem l JOIN lineitem m ON l.l_orderkey = m.l_orderkey AND l.l_linenumber = m.l_linenumber WHERE l.l_partkey <> m.l_partkey",
    "fd_doc_source": _pair("documents", "doc_id", "d", "e", "d.text = e.text AND d.source <> e.source"),
    "cfd_const": "SELECT CAST(o_orderkey AS VARCHAR) AS o FROM orders WHERE o_orderpriority = '1-URGENT' AND o_orderstatus = 'P'",
    "conf_label_copy": "SELECT CAST(d.doc_id AS VARCHAR) AS d, CAST(e.doc_id AS VARCHAR) AS e, CAST(x.doc_id AS VARCHAR) AS x, CAST(y.doc_id AS VARCHAR) AS y FROM documents d JOIN documents e ON d.text = e.text JOIN labels x ON x.doc_id = d.doc_id JOIN labels y ON y.doc_id = e.doc_id WHERE x.quality <> y.quality",
    "conf_turn_roles": "SELECT concat_ws('|', a.conv_id, a.turn) AS a, concat_ws('|', b.conv_id, b.turn) AS b FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND a.turn + 1 = b.turn WHERE a.role = b.role",
    "conf_page_lang": "SELECT CAST(page_id AS VARCHAR) AS p FROM pages WHERE regexp_extract(url, '^https?://[^/]+/([a-z]{2})/', 1) <> regexp_extract(html, '<html[^>]* lang=\"?([a-z]{2})', 1)",
    "conf_signup_first": _pair("events", "event_id", "a", "b", "a.user_id = b.user_id AND a.event_type = 'signup' AND b.event_type = 'purchase' AND a.ts > b.ts"),
    "conf_bench_leak": "SELECT CAST(d.doc_id AS VARCHAR) AS d, CAST(b.item_id AS VARCHAR) AS b, CAST(x.doc_id AS VARCHAR) AS x FROM documents d JOIN labels x ON d.doc_id = x.doc_id JOIN benchmark b ON contains(d.text, b.text) WHERE x.quality <> 1",
    "interp_near_vec": f"WITH t AS (SELECT doc_id, lang, list_distinct(string_split(lower(text), ' ')) AS w, embedding::DOUBLE[] AS e FROM documents JOIN embeddings ON doc_id = vec_id) SELECT CAST(d.doc_id AS VARCHAR) AS d, CAST(e.doc_id AS VARCHAR) AS e, CAST(d.doc_id AS VARCHAR) AS v, CAST(e.doc_id AS VARCHAR) AS w FROM t d, t e WHERE d.lang = e.lang AND d.doc_id < e.doc_id AND list_cosine_similarity(d.e, e.e) >= 0.4 AND NOT {_JACCARD.format('d.w', 'e.w')}",
}


def relations(*names: str) -> list[str]:
    return sorted({a.rel for n in names for a in RULES[n].atoms})


def rule_family(k: int) -> RuleSet:
    """k rules by template over columns of the star schema: bounds on values, dependencies of keys, states of joined tuples,
    orders of pairs inside a key. Pairs meet on keys, so results stay near the size of the data. Kinds take turns."""
    kinds: list[list[str]] = []
    bounds = [("l_quantity", "<=", 49), ("l_discount", "<=", 0.09), ("l_tax", "<=", 0.07), ("l_extendedprice", ">=", 1000)]
    kinds.append([f"lineitem(t), t.{g} = '{s}' => t.{c} {op} {v}" for c, op, v in bounds for g, s in (("l_returnflag", "A"), ("l_returnflag", "N"), ("l_returnflag", "R"), ("l_linestatus", "O"), ("l_linestatus", "F"))])
    kinds.append([f"lineitem(t), lineitem(u), t.l_orderkey = u.l_orderkey, t.l_linenumber = u.l_linenumber => t.{c} = u.{c}" for c in ("l_partkey", "l_suppkey", "l_returnflag", "l_linestatus", "l_shipdate")])
    kinds.append([f"orders(o), lineitem(l), o.o_orderkey = l.l_orderkey, l.l_linestatus = '{line}' => o.o_orderstatus != '{s}'" for s in "FOP" for line in "OF"])
    kinds.append([f"orders(t), orders(u), t.o_custkey = u.o_custkey, t.o_orderpriority = '{p}', t.o_orderkey < u.o_orderkey => t.{c} <= u.{c}" for c in ("o_totalprice", "o_orderdate") for p in ("1-URGENT", "2-HIGH", "3-MEDIUM", "5-LOW")])
    kinds.append([f"customer(c), orders(o), c.c_custkey = o.o_custkey, c.c_mktsegment = '{s}', o.o_orderstatus = '{t}' => o.o_totalprice >= {900 + 50 * i}" for i, s in enumerate(("AUTOMOBILE", "BUILDING", "FURNITURE", "HOUSEHOLD", "MACHINERY")) for t in "FOP"])
    kinds.append([f"supplier(s), lineitem(l), s.s_suppkey = l.l_suppkey, s.s_nationkey = {i}, l.l_returnflag = 'R' => l.l_discount <= 0.09" for i in range(15)])
    kinds.append([f"part(p), lineitem(l), p.p_partkey = l.l_partkey, p.p_size = {i}, l.l_linestatus = 'O' => l.l_quantity >= 2" for i in range(1, 14)])
    kinds.append([f"nation(n), supplier(s), n.n_nationkey = s.s_nationkey, n.n_regionkey = {i} => s.s_acctbal >= -900" for i in range(5)])
    kinds.append([f"nation(n), customer(c), n.n_nationkey = c.c_nationkey, n.n_regionkey = {i} => c.c_acctbal >= -900" for i in range(5)])
    kinds.append([f"customer(t), customer(u), t.c_custkey = u.c_custkey => t.{c} = u.{c}" for c in ("c_name", "c_mktsegment", "c_nationkey")])
    kinds.append([f"part(p), part(q), p.p_name = q.p_name, p.p_brand = q.p_brand => p.{c} = q.{c}" for c in ("p_type", "p_size")])
    kinds.append([f"orders(o), orders(p), o.o_custkey = p.o_custkey, o.o_orderdate = p.o_orderdate => o.{c} = p.{c}" for c in ("o_orderpriority", "o_orderstatus")])
    kinds.append([f"customer(c), c.c_mktsegment = '{s}' => c.c_acctbal >= -950" for s in ("AUTOMOBILE", "BUILDING", "MACHINERY")])
    turns = [own[i] for i in range(max(map(len, kinds))) for own in kinds if i < len(own)]
    return RuleSet([parse_rule(t, f"f{i:03d}") for i, t in enumerate(turns[:k])])


def body_family(x: int) -> Rule:
    """The same head with a growing body over up to four relations (x = 1 to 4 atoms)."""
    atoms = ["lineitem(l)", "orders(o)", "customer(c)", "nation(n)"][:x]
    joins = ["l.l_orderkey = o.o_orderkey", "o.o_custkey = c.c_custkey", "c.c_nationkey = n.n_nationkey"][: x - 1]
    return parse_rule(f"{', '.join([*atoms, *joins])}, l.l_linestatus = 'O' => l.l_returnflag != 'R'", f"body{x}")


def clique_rule(k: int) -> Rule:
    """Violated where a graph edges(src, dst) has k vertices that are all linked."""
    pairs = [(i, j) for i in range(k) for j in range(i + 1, k)]
    atoms = ", ".join(f"edges(e{i}{j})" for i, j in pairs)
    ends = {i: [(f"e{a}{b}.{'src' if a == i else 'dst'}") for a, b in pairs if i in (a, b)] for i in range(k)}
    same = ", ".join(f"{e[0]} = {x}" for e in ends.values() for x in e[1:])
    return parse_rule(f"{atoms}, {same + ', ' if same else ''}e01.src < e01.dst => e01.src = e01.dst", f"clique{k}")


def colouring_rule(edges: list[tuple[int, int]]) -> Rule:
    """Over pairs(a, b) of colours that may meet: violated if the graph can be coloured with them."""
    atoms = ", ".join(f"pairs(e{i})" for i in range(len(edges)))
    ends: dict[int, list[str]] = {}
    for i, (u, v) in enumerate(edges):
        ends.setdefault(u, []).append(f"e{i}.a")
        ends.setdefault(v, []).append(f"e{i}.b")
    same = ", ".join(f"{e[0]} = {x}" for e in ends.values() for x in e[1:])
    return parse_rule(f"{atoms}, {same} => e0.a = e0.b", "colouring")
