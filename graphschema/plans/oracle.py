"""DuckDB forms of the four graphs: what the node and edge rules say, in SQL of its own, to check the Spark plans against."""

from __future__ import annotations

Node = tuple[str, str, str, str]  # id, labels, keys, from

EMAIL, PHONE, LICENSE = r"[a-zA-Z0-9._]+@[a-z0-9.]+", r"[0-9]{3}[- ][0-9]{3,4}", r"(?i)licen[sc]e|copyright"
CUSTOMERS = "customer c LEFT JOIN (SELECT DISTINCT user_id FROM events) v ON c.c_custkey = v.user_id"
ORDERS = "orders o LEFT JOIN (SELECT DISTINCT l_orderkey FROM lineitem) i ON o.o_orderkey = i.l_orderkey"
ITEMS = "(SELECT *, row_number() OVER (PARTITION BY l_orderkey ORDER BY l_partkey, l_suppkey, l_linenumber, l_quantity, l_extendedprice, l_discount, l_tax, l_returnflag, l_linestatus, l_shipdate) AS n FROM lineitem)"
ITEM_ID = "'item:' || l_orderkey || ':' || n"
PROP_K = "(props::JSON->>'$.k')::INT"


def some(**when: str) -> str:
    """A sorted list of the names whose condition holds."""
    cases = ", ".join(f"'{k}'" if v == "true" else f"CASE WHEN {v} THEN '{k}' END" for k, v in sorted(when.items()))
    return f"list_filter([{cases}], lambda x: x IS NOT NULL)"


def all_of(names: str) -> str:
    return "[" + ", ".join(f"'{x}'" for x in sorted(names.split())) + "]"


def labels(*items: str) -> str:
    """Constants in quotes, or expressions (null: absent); sorted."""
    return f"list_sort(list_filter([{', '.join(items)}], lambda x: x IS NOT NULL))"


_places: list[Node] = [
    ("'region:' || r_regionkey", "['Region']", all_of("name regionkey"), "region"),
    ("'nation:' || n_nationkey", "['Nation']", all_of("name nationkey"), "nation"),
]
_event_keys = some(ts="true", value="event_type IN ('purchase', 'view')", severity="event_type = 'error'", k=f"{PROP_K} < 50", flag=f"{PROP_K} < 50 AND value > 100")
_event: Node = ("'event:' || event_id", labels("'Event'", "upper(event_type[1]) || event_type[2:]"), _event_keys, "events")
_personal = {"email": f"regexp_matches(text, '{EMAIL}')", "phone": f"regexp_matches(text, '{PHONE}')", "license": f"regexp_matches(text, '{LICENSE}')"}
_document = dict.fromkeys(("lang", "n_chars", "source", "text"), "true") | _personal
_customer_keys = {"acctbal": "true", "mktsegment": "true", "name": "true", "last_event_ts": "v.user_id IS NOT NULL", "n_events": "v.user_id IS NOT NULL"}
_pages: Node = ("'page:' || page_id", labels("'Page'", "CASE WHEN starts_with(url, 'https:') THEN 'Secure' END"), some(html="true", url="true", query="contains(url, '?')", fragment="contains(url, '#')"), "pages")
_conversation: Node = ("'conversation:' || conv_id", "['Conversation']", some(n_turns="true", system_prompt="s"), "(SELECT conv_id, bool_or(role = 'system') AS s FROM conversations GROUP BY conv_id)")
_turn: Node = ("'turn:' || conv_id || ':' || turn", labels("'Turn'", "upper(role[1]) || role[2:]"), all_of("text turn"), "conversations")
_item: Node = ("'benchmark:' || item_id", "['BenchmarkItem']", "['text']", "benchmark")
_content: list[Node] = [_pages, _conversation, _turn, _item]

NODES: dict[str, list[Node]] = {
    "g1": [
        *_places,
        ("'supplier:' || s_suppkey", "['Supplier']", all_of("acctbal name suppkey"), "supplier"),
        ("'part:' || p_partkey", "['Part']", all_of("brand name partkey retailprice size type"), "part"),
        ("'customer:' || c_custkey", "['Customer']", some(custkey="true", **_customer_keys), CUSTOMERS),
        ("'order:' || o_orderkey", "['Order']", some(orderdate="true", orderkey="true", orderpriority="true", orderstatus="true", totalprice="true", first_ship_date="i.l_orderkey IS NOT NULL"), ORDERS),
        (ITEM_ID, "['LineItem']", all_of("discount extendedprice linenumber linestatus quantity returnflag shipdate tax"), ITEMS),
    ],
    "g2": [
        ("'document:' || d.doc_id", labels("'Document'", "CASE WHEN m.toxic = 1 THEN 'Flagged' END"), some(quality="m.doc_id IS NOT NULL", toxic="m.doc_id IS NOT NULL", **_document), "documents d LEFT JOIN labels m ON d.doc_id = m.doc_id"),
        *_content,
    ],
    "g3": [
        _event,
        ("'customer:' || c_custkey", labels("'Customer'", "CASE WHEN v.user_id IS NOT NULL THEN 'Active' END"), some(**_customer_keys), CUSTOMERS),
        (
            "'order:' || o_orderkey",
            labels("'Order'", "CASE WHEN o_orderpriority = '1-URGENT' THEN 'Urgent' END"),
            some(orderdate="true", totalprice="true", first_ship_date="i.l_orderkey IS NOT NULL", pending_note="o_orderstatus = 'P'", closed_by="o_orderpriority = '1-URGENT' AND o_orderstatus = 'F'"),
            ORDERS,
        ),
    ],
    "g4": [
        *_places,
        ("'supplier:' || s_suppkey", labels("'Supplier'", "'In_' || s_nationkey"), all_of("acctbal name"), "supplier"),
        ("'part:' || p_partkey", labels("'Part'", "p_brand", "'PType_' || p_type"), all_of("brand name partkey retailprice size type"), "part"),
        ("'customer:' || c_custkey", labels("'Customer'", "'Seg_' || c_mktsegment", "'In_' || c_nationkey"), some(**_customer_keys), CUSTOMERS),
        ("'order:' || o_orderkey", labels("'Order'", "'St_' || o_orderstatus", "'Pr_' || o_orderpriority"), some(orderdate="true", totalprice="true", first_ship_date="i.l_orderkey IS NOT NULL"), ORDERS),
        (ITEM_ID, labels("'LineItem'", "'Rf_' || l_returnflag", "'Ls_' || l_linestatus"), all_of("discount extendedprice linenumber quantity shipdate tax"), ITEMS),
        ("'document:' || doc_id", labels("'Document'", "'Src_' || source", "'Lang_' || lang"), some(**_document), "documents"),
        *_content,
        _event,
        ("'vector:' || vec_id", labels("'Vector'", "'Cl_' || label"), "['embedding']", "embeddings"),
        ("'mark:' || doc_id", "[]::VARCHAR[]", all_of("quality toxic"), "labels"),
    ],
}

_commerce_edges = [
    ("'nation:' || n_nationkey", "'region:' || n_regionkey", "IN", "nation"),
    ("'customer:' || c_custkey", "'nation:' || c_nationkey", "IN", "customer"),
    ("'supplier:' || s_suppkey", "'nation:' || s_nationkey", "IN", "supplier"),
    ("'order:' || o_orderkey", "'customer:' || o_custkey", "PLACED_BY", "orders"),
    (ITEM_ID, "'order:' || l_orderkey", "OF", ITEMS),
    (ITEM_ID, "'part:' || l_partkey", "FOR", ITEMS),
    (ITEM_ID, "'supplier:' || l_suppkey", "FROM", ITEMS),
]
_content_edges = [
    ("'turn:' || conv_id || ':' || turn", "'conversation:' || conv_id", "PART_OF", "conversations"),
    ("'turn:' || conv_id || ':' || turn", "'turn:' || conv_id || ':' || before", "FOLLOWS", "(SELECT *, lag(turn) OVER (PARTITION BY conv_id ORDER BY turn) AS before FROM conversations) WHERE before IS NOT NULL"),
    ("'document:' || doc_id", "'benchmark:' || item_id", "QUOTES", "documents d JOIN benchmark b ON length(b.text) > 0 AND contains(d.text, b.text)"),
]
_activity_edges = [
    ("'customer:' || user_id", "'event:' || event_id", "PERFORMED", "events"),
    ("'customer:' || o_custkey", "'order:' || o_orderkey", "PLACED", "orders"),
    ("'event:' || event_id", "'event:' || after", "PRECEDES", "(SELECT *, lead(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS after FROM events) WHERE after IS NOT NULL"),
]
EDGES = {
    "g1": _commerce_edges,
    "g2": _content_edges,
    "g3": _activity_edges,
    "g4": [*_commerce_edges, *_content_edges, *_activity_edges, ("'mark:' || doc_id", "'document:' || doc_id", "ANNOTATES", "labels")],
}


def nodes(g: str) -> str:
    """n: node_id, labels, keys."""
    parts = [f"SELECT {i} AS node_id, {a} AS labels, {k} AS keys FROM {f}" for i, a, k, f in NODES[g]]
    return "n AS (" + " UNION ALL ".join(parts) + ")"


def histogram(g: str) -> str:
    """s: labels, keys, cnt, with their text forms lt, kt."""
    return nodes(g) + ", s AS (SELECT labels, keys, count(*)::BIGINT AS cnt, array_to_string(labels, ',') AS lt, array_to_string(keys, ',') AS kt FROM n GROUP BY labels, keys)"


def edges(g: str) -> str:
    """e: src, dst, label."""
    parts = [f"SELECT {a} AS src, {b} AS dst, '{label}' AS label FROM {f}" for a, b, label, f in EDGES[g]]
    return "e AS (" + " UNION ALL ".join(parts) + ")"


def roots(g: str) -> str:
    """c: root, labels, keys, cnt."""
    return histogram(g) + ", c AS (SELECT unnest(CASE WHEN len(labels) = 0 THEN ['<unlabelled>'] ELSE labels END) AS root, labels, keys, cnt, kt, lt FROM s)"


def similarities(g: str, n: int) -> str:
    """d: the clusters with dice; ref: the reference types."""
    return (
        roots(g)
        + f""", rl AS (SELECT root, list_sort(list_distinct(flatten(list(labels)))) AS ref_labels FROM c GROUP BY root),
f AS (SELECT root, key, sum(cnt) AS w FROM (SELECT root, cnt, unnest(keys) AS key FROM c) GROUP BY root, key),
rk AS (SELECT root, list(key ORDER BY key) AS ref_keys FROM (SELECT root, key, row_number() OVER (PARTITION BY root ORDER BY w DESC, key) AS r FROM f) WHERE r <= {n} GROUP BY root),
ref AS (SELECT rl.root, ref_labels, coalesce(ref_keys, []::VARCHAR[]) AS ref_keys FROM rl LEFT JOIN rk ON rl.root = rk.root),
d AS (SELECT c.*, CASE WHEN len(labels) + len(keys) + len(ref_labels) + len(ref_keys) = 0 THEN 1.0
  ELSE 2.0::DOUBLE * (len(list_intersect(labels, ref_labels)) + len(list_intersect(keys, ref_keys))) / (len(labels) + len(keys) + len(ref_labels) + len(ref_keys)) END AS dice
  FROM c JOIN ref ON c.root = ref.root)"""
    )


def em(rounds: int) -> str:
    """em: the mixture of every root after each round; pts: its weighted points on [0, 1]. Needs d."""
    lp = lambda k, w: f"ln({w}) - 0.5 * (ln(2 * pi() * v{k}) + (x - m{k}) * (x - m{k}) / v{k})"
    odds = f"({lp('2', '1 - w1')}) - ({lp('1', 'w1')})"
    return f""", dd AS (SELECT root, round(dice, 12) AS q, sum(cnt)::DOUBLE AS w FROM d GROUP BY root, round(dice, 12)),
span AS (SELECT root, min(q) AS lo, max(q) AS hi FROM dd GROUP BY root HAVING min(q) < max(q)),
pts AS (SELECT dd.root, (q - lo) / (hi - lo) AS x, w, q FROM dd JOIN span ON dd.root = span.root),
ini AS (SELECT root, sum(w * x) / sum(w) AS mean, sum(w * x * x) / sum(w) AS sq FROM pts GROUP BY root),
em AS (
  SELECT root, 0 AS i, 0.5::DOUBLE AS w1, 0.0::DOUBLE AS m1, greatest(1e-6, sq - mean * mean) AS v1, 1.0::DOUBLE AS m2, greatest(1e-6, sq - mean * mean) AS v2 FROM ini
  UNION ALL
  SELECT root, i + 1, sum(w * r) / sum(w), sum(w * r * x) / sum(w * r), greatest(1e-6, sum(w * r * x * x) / sum(w * r) - pow(sum(w * r * x) / sum(w * r), 2)),
         sum(w * (1 - r) * x) / sum(w * (1 - r)), greatest(1e-6, sum(w * (1 - r) * x * x) / sum(w * (1 - r)) - pow(sum(w * (1 - r) * x) / sum(w * (1 - r)), 2))
  FROM (SELECT em.root, i, x, w, 1 / (1 + exp({odds})) AS r FROM em JOIN pts ON em.root = pts.root WHERE i < {rounds})
  GROUP BY root, i)"""


def em_2d(g: str, root: str, n: int, rounds: int) -> str:
    """The mixture over (Dice of labels, Dice of keys) of one root after each round, with a ridge on every covariance."""
    det = lambda j: f"(a{j} * d{j} - b{j} * b{j})"
    lp = lambda j, w: f"ln({w}) - 0.5 * (2 * ln(2 * pi()) + ln{det(j)} + (d{j} * (x - p{j}) * (x - p{j}) - 2 * b{j} * (x - p{j}) * (y - q{j}) + a{j} * (y - q{j}) * (y - q{j})) / {det(j)})"
    half = lambda j, r: f"sum(w * {r}) AS n{j}, sum(w * {r} * x) AS x{j}, sum(w * {r} * y) AS y{j}, sum(w * {r} * x * x) AS xx{j}, sum(w * {r} * x * y) AS xy{j}, sum(w * {r} * y * y) AS yy{j}"
    new = lambda j: f"x{j} / n{j}, y{j} / n{j}, xx{j} / n{j} - pow(x{j} / n{j}, 2) + 1e-6, xy{j} / n{j} - x{j} / n{j} * y{j} / n{j}, yy{j} / n{j} - pow(y{j} / n{j}, 2) + 1e-6"
    sim = lambda a, b: f"round(2.0::DOUBLE * len(list_intersect({a}, {b})) / (len({a}) + len({b})), 12)"
    return f"""WITH RECURSIVE {similarities(g, n)},
raw AS MATERIALIZED (SELECT {sim('labels', 'ref_labels')} AS s, {sim('keys', 'ref_keys')} AS t, sum(cnt)::DOUBLE AS w FROM c JOIN ref ON c.root = ref.root WHERE c.root = '{root}' GROUP BY ALL),
sp AS MATERIALIZED (SELECT min(s) AS s0, max(s) AS s1, min(t) AS t0, max(t) AS t1 FROM raw),
pt AS MATERIALIZED (SELECT (s - s0) / CASE WHEN s1 > s0 THEN s1 - s0 ELSE 1 END AS x, (t - t0) / CASE WHEN t1 > t0 THEN t1 - t0 ELSE 1 END AS y, w FROM raw, sp),
st AS MATERIALIZED (SELECT sum(w * x) / sum(w) AS mx, sum(w * y) / sum(w) AS my, sum(w * x * x) / sum(w) AS sxx, sum(w * x * y) / sum(w) AS sxy, sum(w * y * y) / sum(w) AS syy FROM pt),
m AS (
  SELECT 0 AS i, 0.5::DOUBLE AS w1, 0.0::DOUBLE AS p1, 0.0::DOUBLE AS q1, sxx - mx * mx + 1e-6 AS a1, sxy - mx * my AS b1, syy - my * my + 1e-6 AS d1, 1.0::DOUBLE AS p2, 1.0::DOUBLE AS q2, sxx - mx * mx + 1e-6 AS a2, sxy - mx * my AS b2, syy - my * my + 1e-6 AS d2 FROM st
  UNION ALL
  SELECT i + 1, n1 / (n1 + n2), {new('1')}, {new('2')} FROM (SELECT i, {half('1', 'r')}, {half('2', '(1 - r)')} FROM (SELECT i, x, y, w, 1 / (1 + exp(({lp('2', '1 - w1')}) - ({lp('1', 'w1')}))) AS r FROM m, pt WHERE i < {rounds}) GROUP BY i))
SELECT i AS round, round(w1, 5) AS w1, round(p1, 5) AS ma1, round(q1, 5) AS mb1, round(a1, 5) AS saa1, round(b1, 5) AS sab1, round(b1, 5) AS sba1, round(d1, 5) AS sbb1, round(p2, 5) AS ma2, round(q2, 5) AS mb2, round(a2, 5) AS saa2, round(b2, 5) AS sab2, round(b2, 5) AS sba2, round(d2, 5) AS sbb2 FROM m WHERE i > 0"""


def _level(k: int, n: int, max_iter: int, tol: float, contiguous: bool) -> str:
    """Clusters of level k (c{k}) to those of the next: similarities, the mixture until it gains less than tol, sides."""
    lp = lambda j, w: f"ln({w}) - 0.5 * (ln(2 * pi() * v{j}) + (x - m{j}) * (x - m{j}) / v{j})"
    one, two = lp("1", "w1"), lp("2", "1 - w1")
    first = "CASE WHEN x <= (m1 + m2) / 2 THEN m1 <= m2 ELSE m1 > m2 END" if contiguous else "CASE WHEN abs(a - b) < 1e-12 THEN m1 > m2 ELSE a > b END"
    return f""", rl{k} AS MATERIALIZED (SELECT path, list_sort(list_distinct(flatten(list(labels)))) AS ref_labels FROM c{k} GROUP BY path),
rk{k} AS MATERIALIZED (SELECT path, list(key) AS ref_keys FROM (SELECT path, key, row_number() OVER (PARTITION BY path ORDER BY w DESC, key) AS r FROM (SELECT path, key, sum(cnt) AS w FROM (SELECT path, cnt, unnest(keys) AS key FROM c{k}) GROUP BY path, key)) WHERE r <= {n} GROUP BY path),
ref{k} AS MATERIALIZED (SELECT rl{k}.path, ref_labels, coalesce(ref_keys, []::VARCHAR[]) AS ref_keys FROM rl{k} LEFT JOIN rk{k} ON rl{k}.path = rk{k}.path),
d{k} AS MATERIALIZED (SELECT c{k}.*, CASE WHEN len(labels) + len(keys) + len(ref_labels) + len(ref_keys) = 0 THEN 1.0
  ELSE 2.0::DOUBLE * (len(list_intersect(labels, ref_labels)) + len(list_intersect(keys, ref_keys))) / (len(labels) + len(keys) + len(ref_labels) + len(ref_keys)) END AS dice
  FROM c{k} JOIN ref{k} ON c{k}.path = ref{k}.path),
q{k} AS MATERIALIZED (SELECT path, round(dice, 12) AS q, sum(cnt)::DOUBLE AS w FROM d{k} GROUP BY ALL),
p{k} AS MATERIALIZED (SELECT q{k}.path, q, w, (q - lo) / (hi - lo) AS x FROM q{k} JOIN (SELECT path, min(q) AS lo, max(q) AS hi FROM q{k} GROUP BY path HAVING min(q) < max(q)) z ON q{k}.path = z.path),
i{k} AS MATERIALIZED (SELECT path, sum(w * x) / sum(w) AS mean, sum(w * x * x) / sum(w) AS sq FROM p{k} GROUP BY path),
e{k} AS (
  SELECT path, 0 AS i, 0.5::DOUBLE AS w1, 0.0::DOUBLE AS m1, greatest(1e-6, sq - mean * mean) AS v1, 1.0::DOUBLE AS m2, greatest(1e-6, sq - mean * mean) AS v2, -1e300::DOUBLE AS ll, false AS done FROM i{k}
  UNION ALL
  SELECT path, i + 1, n1 / n, s1 / n1, greatest(1e-6, t1 / n1 - pow(s1 / n1, 2)), s2 / n2, greatest(1e-6, t2 / n2 - pow(s2 / n2, 2)), gain, i >= 1 AND gain - ll < {tol}
  FROM (SELECT path, i, ll, sum(w) AS n, sum(w * r) AS n1, sum(w * r * x) AS s1, sum(w * r * x * x) AS t1, sum(w * (1 - r)) AS n2, sum(w * (1 - r) * x) AS s2, sum(w * (1 - r) * x * x) AS t2, sum(w * (greatest(a, b) + ln(1 + exp(-abs(a - b))))) / sum(w) AS gain
    FROM (SELECT e{k}.path, i, ll, x, w, {one} AS a, {two} AS b, 1 / (1 + exp(({two}) - ({one}))) AS r FROM e{k} JOIN p{k} ON e{k}.path = p{k}.path WHERE i < {max_iter} AND NOT done) GROUP BY path, i, ll)),
l{k} AS MATERIALIZED (SELECT * FROM e{k} QUALIFY i = max(i) OVER (PARTITION BY path)),
a{k} AS MATERIALIZED (SELECT path, q, {first} AS first FROM (SELECT p{k}.path, q, x, m1, m2, {one} AS a, {two} AS b FROM p{k} JOIN l{k} ON p{k}.path = l{k}.path)),
t{k} AS MATERIALIZED (SELECT path FROM a{k} GROUP BY path HAVING min(first) <> max(first)),
c{k + 1} AS MATERIALIZED (SELECT d{k}.path || CASE WHEN first THEN 'a' ELSE 'b' END AS path, root, labels, keys, cnt, lt, kt FROM d{k} JOIN t{k} ON d{k}.path = t{k}.path JOIN a{k} ON d{k}.path = a{k}.path AND round(dice, 12) = q)"""


def discovery(g: str, n: int = 2, levels: int = 7, max_iter: int = 100, tol: float = 1e-6, contiguous: bool = False, unlabeled: str = "bucket", parent_from: str = "keys") -> str:
    """Recursive splitting, one chain of tables a level. cl: signatures of every cluster with dice and whether it was split; cs: clusters with their type's
    labels and keys; ty: types; su: subtype edges; lf: the type of every signature."""
    whole = f"WITH RECURSIVE {roots(g).replace(', s AS (', ', s AS MATERIALIZED (').replace(', c AS (', ', c AS MATERIALIZED (')}, c0 AS MATERIALIZED (SELECT root || '/' AS path, root, labels, keys, cnt, lt, kt FROM c{' WHERE len(labels) > 0' if unlabeled == 'skip' else ''})"
    whole += "".join(_level(k, n, max_iter, tol, contiguous) for k in range(levels))
    rows = " UNION ALL ".join(f"SELECT d{k}.*, {k} AS depth, t{k}.path IS NOT NULL AS split, ref{k}.ref_keys FROM d{k} LEFT JOIN t{k} ON d{k}.path = t{k}.path JOIN ref{k} ON d{k}.path = ref{k}.path" for k in range(levels))
    runs = " UNION ALL ".join(f"SELECT path, i FROM l{k}" for k in range(levels))
    slot = "kc" if parent_from == "keys" else "CASE WHEN split AND len(halves) > 0 THEN halves WHEN split THEN list_sort(ref_keys) ELSE kc END"
    half = "(SELECT path, list(x ORDER BY x) AS halves FROM (SELECT up AS path, x FROM (SELECT DISTINCT path, path[:-2] AS up, unnest(labels) AS x FROM cl WHERE depth > 0) GROUP BY up, x HAVING count(*) = 2) GROUP BY path)"
    return (
        whole
        + f""", cl AS MATERIALIZED ({rows}),
kx AS MATERIALIZED (SELECT path, key, count(*) AS c FROM (SELECT path, unnest(keys) AS key FROM cl) GROUP BY path, key),
lx AS MATERIALIZED (SELECT path, label, count(*) AS c FROM (SELECT path, unnest(labels) AS label FROM cl) GROUP BY path, label),
cz AS MATERIALIZED (SELECT path, root, depth, split, ref_keys, count(*) AS n_sigs, sum(cnt)::BIGINT AS cnt, string_agg(lt || '|' || kt, ';' ORDER BY lt, kt) AS content FROM cl GROUP BY path, root, depth, split, ref_keys),
cy AS MATERIALIZED (SELECT cz.*, coalesce(kk.ka, []::VARCHAR[]) AS ka, coalesce(kk.kc, []::VARCHAR[]) AS kc, coalesce(ll.lc, []::VARCHAR[]) AS lc, coalesce(hh.halves, []::VARCHAR[]) AS halves FROM cz
  LEFT JOIN (SELECT kx.path, list(key ORDER BY key) AS ka, list(key ORDER BY key) FILTER (c = n_sigs) AS kc FROM kx JOIN cz ON kx.path = cz.path GROUP BY kx.path) kk ON cz.path = kk.path
  LEFT JOIN (SELECT lx.path, list(label ORDER BY label) FILTER (c = n_sigs) AS lc FROM lx JOIN cz ON lx.path = cz.path GROUP BY lx.path) ll ON cz.path = ll.path
  LEFT JOIN {half} hh ON cz.path = hh.path),
cx AS MATERIALIZED (SELECT * REPLACE ({slot} AS kc) FROM cy),
cs AS MATERIALIZED (SELECT *, substring(sha1(array_to_string(lc, ',') || '|' || array_to_string(kc, ',')), 1, 16) AS tid FROM cx),
ri AS MATERIALIZED ({runs}),
su AS MATERIALIZED (SELECT DISTINCT a.tid AS child, b.tid AS parent FROM cs a JOIN cs b ON b.path = a.path[:-2] WHERE a.depth > 0 AND a.tid <> b.tid),
inh AS MATERIALIZED (SELECT child, list_distinct(flatten(list(kc))) AS above FROM su JOIN cs ON su.parent = cs.tid GROUP BY child),
si AS MATERIALIZED (SELECT DISTINCT substring(sha1(lt || '|' || kt), 1, 16) AS tid FROM s),
ty AS MATERIALIZED (SELECT cs.tid, any_value(lc) AS lc, any_value(kc) AS kc, list_distinct(flatten(list(ka))) AS ka, max(cnt) AS cnt, min(depth) AS depth, max(above) AS above FROM cs LEFT JOIN inh ON cs.tid = inh.child GROUP BY cs.tid),
tn AS MATERIALIZED (SELECT ty.*, si.tid IS NOT NULL AS has_instances FROM ty LEFT JOIN si ON ty.tid = si.tid),
lf AS MATERIALIZED (SELECT lt, kt, tid FROM (SELECT cl.lt, cl.kt, cs.tid, row_number() OVER (PARTITION BY cl.lt, cl.kt ORDER BY cl.depth DESC, CASE WHEN n_sigs = 1 THEN 1.0 ELSE round(dice, 12) END DESC, cs.tid) AS r FROM cl JOIN cs ON cl.path = cs.path WHERE NOT cl.split) WHERE r = 1)"""
    )


TYPES = " SELECT tid AS type_id, array_to_string(lc, ',') AS labels, array_to_string(kc, ',') AS mandatory, array_to_string(list_sort(list_filter(ka, lambda x: NOT list_contains(kc, x))), ',') AS optional, array_to_string(list_filter(kc, lambda x: NOT list_contains(coalesce(above, []::VARCHAR[]), x)), ',') AS own_keys, cnt, depth, has_instances FROM tn"
SUBTYPES = " SELECT child, parent FROM su"
COUNTERS = " SELECT (SELECT count(DISTINCT root) FROM cs)::BIGINT AS roots, (SELECT count(DISTINCT content) FROM cs)::BIGINT AS clusters, (SELECT count(*) FROM ri)::BIGINT AS fits, (SELECT sum(i) FROM ri)::BIGINT AS iterations, (SELECT max(depth) FROM cs) AS depth, {n} AS n_used, (SELECT count(*) FROM cs WHERE NOT split AND n_sigs > 1)::BIGINT AS unresolved, (SELECT count(*) FROM s)::BIGINT AS signatures"
ACCURACY = ", ft AS (SELECT DISTINCT array_to_string(lc, ',') AS l, array_to_string(kc, ',') AS k FROM tn WHERE has_instances), mm AS (SELECT (SELECT count(*) FROM (SELECT l, k FROM ft INTERSECT SELECT lt, kt FROM s)) AS hit, (SELECT count(*) FROM ft) AS nf, (SELECT count(*) FROM s) AS nt), pr AS (SELECT hit / nf AS precision, hit / nt AS recall, CASE WHEN hit = 0 THEN 0.0 ELSE 2 * (hit / nf) * (hit / nt) / (hit / nf + hit / nt) END AS f1 FROM mm)"
WALK = ", wk AS (SELECT DISTINCT parent AS node, 0 AS d FROM su UNION ALL SELECT su.child, d + 1 FROM wk JOIN su ON su.parent = wk.node)"
STRUCTURE = "(SELECT count(*) FROM tn)::BIGINT AS node_types, {edge_types} AS edge_types, (SELECT count(*) FROM su)::BIGINT AS subtype_edges, (SELECT coalesce(max(d), 0) FROM wk)::BIGINT AS depth"


def discovered_structure(g: str) -> str:
    """Counts of what the literal method finds; an edge type is a label between the types of its ends."""
    ends = ", it AS (SELECT node_id, tid FROM n JOIN lf ON array_to_string(n.labels, ',') = lf.lt AND array_to_string(n.keys, ',') = lf.kt), et AS (SELECT DISTINCT a.tid AS src, label, b.tid AS dst FROM e JOIN it a ON e.src = a.node_id JOIN it b ON e.dst = b.node_id)"
    return discovery(g) + f", {edges(g)}" + WALK + ends + " SELECT " + STRUCTURE.format(edge_types="(SELECT count(*) FROM et)::BIGINT")
