"""DuckDB SQL that the driver holds against the queries: the JSON is composed anew and walked by json_tree."""

from __future__ import annotations

DOCS = {
    "W1": "SELECT event_id AS id, props::JSON AS json FROM events",
    "W1b": "SELECT r_regionkey AS id, to_json(r) AS json FROM region r UNION ALL SELECT n_nationkey, to_json(n) FROM nation n UNION ALL SELECT s_suppkey, to_json(s) FROM supplier s UNION ALL SELECT p_partkey, to_json(p) FROM part p",
    "W2": """SELECT event_id AS id, json_merge_patch('{}'::JSON, json_object('id', event_id, 'ts', ts::VARCHAR, 'type', event_type,
      'actor', json_object('id', user_id, 'segment', CASE WHEN event_id % 3 = 0 THEN coalesce(c_mktsegment, 'none') END),
      'payload', json_object(
        'x', CASE WHEN event_type = 'click' THEN event_id % 100 END, 'y', CASE WHEN event_type = 'click' THEN event_id % 50 END, 'target', CASE WHEN event_type = 'click' THEN 'button' END,
        'url', CASE WHEN event_type = 'view' THEN '/p/' || event_id END, 'ref', CASE WHEN event_type = 'view' AND event_id % 3 = 0 THEN 'home' END,
        'amount', CASE WHEN event_type = 'purchase' THEN 1.5 END, 'currency', CASE WHEN event_type = 'purchase' THEN 'EUR' END,
        'items', CASE WHEN event_type = 'purchase' THEN to_json(list_transform(range(event_id % 4 + 1), lambda k: {'sku': 's', 'qty': 1})) END,
        'plan', CASE WHEN event_type = 'signup' THEN 'basic' END, 'email', CASE WHEN event_type = 'signup' THEN 'a@b.c' END, 'terms', CASE WHEN event_type = 'signup' THEN true END,
        'code', CASE WHEN event_type = 'error' THEN event_id % 7 END, 'message', CASE WHEN event_type = 'error' THEN 'failed' END, 'stack', CASE WHEN event_type = 'error' THEN to_json(['at', 'at']) END))) AS json
      FROM events LEFT JOIN customer ON user_id = c_custkey""",
    "W2n": "SELECT event_id AS id, json_object('type', event_type, 'payload', json_object(event_type, 1.5)) AS json FROM events",
    "W3": """SELECT o_custkey AS id, json_object('custkey', o_custkey, 'segment', any_value(c_mktsegment), 'counts', json_group_object(p_name, n)) AS json FROM
      (SELECT o_custkey, p_name, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey GROUP BY ALL) JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey""",
    "W3k": """SELECT o_custkey AS id, json_object('custkey', o_custkey, 'segment', any_value(c_mktsegment), 'counts', json_group_object(l_partkey::VARCHAR, n)) AS json FROM
      (SELECT o_custkey, l_partkey, count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY ALL) JOIN customer ON o_custkey = c_custkey GROUP BY o_custkey""",
    "W4": """SELECT min(e) AS id, json_object('user', user_id, 'type', event_type, 'time', json_group_object(day, hours)) AS json FROM
      (SELECT user_id, event_type, week, day, min(e) AS e, json_group_object(hour, n) AS hours FROM
        (SELECT user_id, event_type, floor(epoch(ts) / 604800) AS week, strftime(ts, '%A') AS day, strftime(ts, '%H:00') AS hour, min(event_id) AS e, count(*) AS n FROM events GROUP BY ALL)
       GROUP BY user_id, event_type, week, day) GROUP BY user_id, event_type, week""",
    "W5": """SELECT doc_id AS id, json_object('doc_id', doc_id, 'lang', lang, 'signatures', json_object(source, json_object('ed25519:' || (doc_id % 7), 'x')), 'users', json_object('u' || (doc_id % 50), 1)) AS json FROM documents""",
    "W7": """SELECT vec_id AS id, json_merge_patch('{}'::JSON, json_object('id', vec_id, 'coordinates', json_object('type', 'Point', 'coordinates', [0.5, 0.5]), 'tags', list_transform(range(vec_id % 4 + 1), lambda k: 't'),
      'quoted', CASE WHEN vec_id % 4 = 0 THEN json_object('id', vec_id, 'coordinates', json_object('type', 'Point', 'coordinates', [0.5, 0.5]), 'tags', list_transform(range(vec_id % 4 + 1), lambda k: 't')) END,
      'deleted', CASE WHEN vec_id % 25 = 0 THEN true END)) AS json FROM embeddings""",
    "W9b": "SELECT p_partkey AS id, json_merge_patch('{}'::JSON, json_object('partkey', p_partkey, 'name', p_name, "
    + ", ".join(f"'o{j}', CASE WHEN (p_partkey * {2 * j + 3} + {j * j} + p_partkey // 8) % {(3, 4, 5, 7)[j % 4]} = 0 THEN 1 END" for j in range(10))
    + ")) AS json FROM part",
    "W13": "SELECT c_custkey AS id, json_object('custkey', c_custkey, 'name', c_name, 'years', json_object('2020', 1, '2021', 1, '2022', 1), 'compliments', json_object('cool', 1, 'funny', 1, 'useful', 1)) AS json FROM customer",
    "W15": """SELECT t.conv_id AS id, json_object('conv', t.conv_id, 'turns', turns, 'roles', roles) AS json FROM
      (SELECT conv_id, json_group_array(json_object('role', role, 'text', text)) AS turns FROM conversations GROUP BY conv_id) t JOIN
      (SELECT conv_id, json_group_object(role, n) AS roles FROM (SELECT conv_id, role, count(*) AS n FROM conversations GROUP BY ALL) GROUP BY conv_id) r ON t.conv_id = r.conv_id""",
}


def _with(w: str) -> str:
    kind = "CASE t.type WHEN 'OBJECT' THEN 'O' WHEN 'ARRAY' THEN 'A' WHEN 'VARCHAR' THEN 'S' WHEN 'BOOLEAN' THEN 'B' WHEN 'NULL' THEN 'N' ELSE 'R' END"
    return f"WITH docs AS ({DOCS[w]}), nodes AS (SELECT d.id AS doc, t.id AS node, t.parent AS parent, t.fullkey AS path, t.key AS key, {kind} AS kind FROM docs d, json_tree(d.json) t) "


def kind_counts(w: str) -> str:
    return _with(w) + "SELECT kind, count(*) AS n FROM nodes GROUP BY kind"


def node_count(w: str) -> str:
    return _with(w) + "SELECT path, kind, count(*) AS n FROM nodes GROUP BY ALL"


def _typed(w: str) -> str:
    return _with(w) + ", typed AS (SELECT doc, string_agg(path || ':' || kind, ',' ORDER BY path || ':' || kind) AS type_key FROM nodes GROUP BY doc) "


def distinct_types(w: str) -> str:
    return _typed(w) + "SELECT type_key, count(*) AS n FROM typed GROUP BY type_key"


def exact_entropy(w: str) -> str:
    return _typed(w) + "SELECT round(log2(count(DISTINCT type_key)), 6) AS entropy FROM typed"


def key_merge_nodes(w: str) -> str:
    return (
        _with(w)
        + r""", g AS (SELECT doc, node, parent, regexp_replace(path, '\[\d+\]', '[*]', 'g') AS path, kind FROM nodes),
    rows_ AS (SELECT c.path, c.kind, p.path AS up, p.kind AS up_kind FROM g c LEFT JOIN g p ON c.doc = p.doc AND c.parent = p.node),
    total AS (SELECT path, count(*) AS n FROM g GROUP BY path), holders AS (SELECT path, kind, count(*) AS n FROM g GROUP BY ALL)
    SELECT r.path, r.kind, any_value(t.n = h.n) AS required, count(*) AS n FROM rows_ r JOIN total t ON r.path = t.path LEFT JOIN holders h ON r.up = h.path AND r.up_kind = h.kind GROUP BY r.path, r.kind"""
    )


def key_entropy(w: str) -> str:
    return (
        _with(w)
        + """, boxes AS (SELECT doc, node, path, kind FROM nodes WHERE kind IN ('O', 'A')), total AS (SELECT path, kind, count(*) AS n FROM boxes GROUP BY ALL),
    sized AS (SELECT b.path, b.kind, b.doc, b.node, count(c.node) AS len FROM boxes b LEFT JOIN nodes c ON c.doc = b.doc AND c.parent = b.node GROUP BY ALL),
    counts AS (SELECT b.path, b.kind, c.key::VARCHAR AS key, count(*) AS c FROM boxes b JOIN nodes c ON c.doc = b.doc AND c.parent = b.node WHERE b.kind = 'O' GROUP BY ALL
      UNION ALL SELECT path, kind, len::VARCHAR, count(*) FROM sized WHERE kind = 'A' GROUP BY ALL)
    SELECT t.path, t.kind, t.n, count(c.key) AS n_keys, round(greatest(0.0, coalesce(-sum(c.c / t.n * ln(c.c / t.n)), 0.0)), 6) AS entropy FROM total t LEFT JOIN counts c ON t.path = c.path AND t.kind = c.kind GROUP BY t.path, t.kind, t.n"""
    )


def collections_json(w: str, pool: str, alike: list[str]) -> str:
    """Decisions over the walked JSON: steps that match `pool` are one place, the containers `alike` hold similar values."""
    stats = key_entropy(w).replace("t.fullkey AS path", f"regexp_replace(t.fullkey, '{pool}', '\\1[*]', 'g') AS path")
    same = ", ".join(f"'{p}'" for p in alike)
    return f"SELECT path, kind, n, n_keys, entropy, path NOT IN ({same}) AS dissimilar, path IN ({same}) AND entropy > 1 AS is_collection FROM ({stats})"


def collections(levels: list[tuple[str, str, bool]]) -> str:
    """levels: (path, relation with columns i (instance) and k (key, or length below `path|A`), dissimilar): closed forms over base columns."""
    parts = [
        f"SELECT '{path.split('|')[0]}' AS path, '{path[-1] if '|' in path else 'O'}' AS kind, any_value(n) AS n, count(*) AS n_keys, round(greatest(0.0, -sum(c / n * ln(c / n))), 6) AS entropy, {'true' if unlike else 'false'} AS dissimilar, {'false' if unlike else '-sum(c / n * ln(c / n)) > 1'} AS is_collection FROM (SELECT k, count(*) AS c, any_value(total) AS n FROM (SELECT k, (SELECT count(DISTINCT i) FROM ({rel})) AS total FROM ({rel})) GROUP BY k)"
        for path, rel, unlike in levels
    ]
    return " UNION ALL ".join(parts)


def _fields(rel: str, names: list[str]) -> str:
    return " UNION ALL ".join(f"SELECT i, '{n}' AS k FROM ({rel})" for n in names)


BOUGHT = "SELECT DISTINCT o_custkey AS i, {key} AS k FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey"
_VECTOR = {
    "W2": "SELECT doc, string_agg(path, ',' ORDER BY path) AS fv FROM nodes WHERE path <> '$' AND path NOT LIKE '$.payload.items[%' GROUP BY doc",
    "W9b": "SELECT doc, string_agg(path, ',' ORDER BY path) AS fv FROM nodes WHERE path <> '$' GROUP BY doc",
}


def feature_vectors(w: str) -> str:
    return _with(w) + f"SELECT fv, count(*) AS n FROM ({_VECTOR[w]}) GROUP BY fv"


def bicluster_seeds(w: str) -> str:
    return _with(w) + f", v AS (SELECT DISTINCT fv, string_split(fv, ',') AS l FROM ({_VECTOR[w]})) SELECT a.fv AS seed FROM v a WHERE NOT EXISTS (SELECT 1 FROM v b WHERE len(b.l) > len(a.l) AND list_has_all(b.l, a.l))"


def _bucket(id_: str, trial: int = 1) -> str:
    return f"(('0x' || substr(md5({id_} || '-{trial}'), 1, 8))::UBIGINT % 1000)"


def recall_key_merge(fraction: float) -> str:
    rel = BOUGHT.format(key="l_partkey")
    return f"""WITH b AS ({rel}), s AS (SELECT i, k, {_bucket('i')} AS u FROM b), seen AS (SELECT DISTINCT k FROM s WHERE u < {round(1000 * fraction)}),
    test AS (SELECT i, bool_and(k IN (SELECT k FROM seen)) AS ok FROM s WHERE u >= 900 GROUP BY i) SELECT round(avg(ok::INT), 6) AS recall FROM test"""


ORACLES: dict[str, str] = {}
for _w in ("W1", "W1b", "W2", "W5", "W7", "W13", "W15"):
    ORACLES[f"kind_counts_{_w}"] = kind_counts(_w)
for _w in ("W2", "W7"):
    ORACLES[f"node_count_{_w}"] = node_count(_w)
for _w in ("W1", "W2", "W7", "W9b", "W13"):
    ORACLES[f"distinct_types_{_w}"] = distinct_types(_w)
for _w in ("W2", "W9b", "W13"):
    ORACLES[f"exact_entropy_{_w}"] = exact_entropy(_w)
for _w in ("W1", "W2", "W3", "W5", "W7", "W9b", "W13", "W15"):
    ORACLES[f"key_merge_nodes_{_w}"] = key_merge_nodes(_w)
for _w in ("W2", "W2n", "W3", "W3k", "W4", "W5", "W7", "W13", "W15"):
    ORACLES[f"key_entropy_{_w}"] = key_entropy(_w)
for _w in ("W2", "W9b"):
    ORACLES[f"feature_vectors_{_w}"] = feature_vectors(_w)
    ORACLES[f"bicluster_seeds_{_w}"] = bicluster_seeds(_w)
for _w, _key in (("W3", "p_name"), ("W3k", "l_partkey")):
    _rel = BOUGHT.format(key=_key)
    ORACLES[f"collections_{_w}"] = collections([("$", _fields(f"SELECT DISTINCT i FROM ({_rel})", ["custkey", "segment", "counts"]), True), ("$.counts", _rel, False)])
ORACLES["collections_W2n"] = collections([("$", _fields("SELECT event_id AS i FROM events", ["type", "payload"]), True), ("$.payload", "SELECT event_id AS i, event_type AS k FROM events", False)])
ORACLES["collections_W5"] = collections(
    [
        ("$", _fields("SELECT doc_id AS i FROM documents", ["doc_id", "lang", "signatures", "users"]), True),
        ("$.signatures", "SELECT doc_id AS i, source AS k FROM documents", False),
        ("$.users", "SELECT doc_id AS i, (doc_id % 50)::VARCHAR AS k FROM documents", False),
        ("$.signatures.*", "SELECT doc_id AS i, (doc_id % 7)::VARCHAR AS k FROM documents", False),
    ]
)
_visit = "SELECT DISTINCT user_id || '/' || event_type || '/' || floor(epoch(ts) / 604800) AS v, strftime(ts, '%A') AS d, strftime(ts, '%H') AS h FROM events"
ORACLES["collections_W4"] = collections(
    [
        ("$", _fields(f"SELECT DISTINCT v AS i FROM ({_visit})", ["user", "type", "time"]), True),
        ("$.time", f"SELECT DISTINCT v AS i, d AS k FROM ({_visit})", False),
        ("$.time.*", f"SELECT v || d AS i, h AS k FROM ({_visit})", False),
    ]
)
ORACLES["collections_W2"] = collections_json("W2", r"(\.items)\[\d+\]", ["$.payload.items", "$.payload.stack"])
ORACLES["collections_W7"] = collections_json("W7", r"(never)", ["$.coordinates.coordinates", "$.tags", "$.quoted.coordinates.coordinates", "$.quoted.tags"])
_turn = "SELECT conv_id || '/' || turn || '/' || role || '/' || row_number() OVER () AS i FROM conversations"
ORACLES["collections_W15"] = collections(
    [
        ("$", _fields("SELECT DISTINCT conv_id AS i FROM conversations", ["conv", "turns", "roles"]), True),
        ("$.roles", "SELECT DISTINCT conv_id AS i, role AS k FROM conversations", False),
        ("$.turns|A", "SELECT conv_id AS i, count(*) AS k FROM conversations GROUP BY 1", False),
        ("$.turns[*]", _fields(_turn, ["role", "text"]), False),
    ]
)
ORACLES["collections_W7b"] = collections([("$", _fields("SELECT vec_id AS i FROM embeddings", ["id", "v"]), True), ("$.v|A", "SELECT vec_id AS i, len(embedding) AS k FROM embeddings", False)])
ORACLES["collections_W11"] = collections([("$|A", "SELECT n_nationkey AS i, 3 AS k FROM nation", True)])
ORACLES["collections_W3_off"] = ORACLES["collections_W3"].replace("-sum(c / n * ln(c / n)) > 1", "false")


def _nodes(counts: str, rows: list[tuple[str, str, str, str, str, str, str, str]]) -> str:
    """Rows (path, kind, role, n, n_parent, min_len, max_len, domain) of expressions over one row of counts."""
    parts = [f"SELECT '{p}' AS entity_path, '{k}' AS kind, '{r}' AS role, {n} = {up} AS required, ({n})::BIGINT AS n_present, ({up})::BIGINT AS n_parent, ({lo})::BIGINT AS min_len, ({hi})::BIGINT AS max_len, ({dom})::BIGINT AS domain_size FROM t" for p, k, r, n, up, lo, hi, dom in rows]
    return f"WITH t AS ({counts}) " + " UNION ALL ".join(parts)


ORACLES["schema_nodes_W3"] = _nodes(
    f"SELECT count(*) AS n, sum(c) AS k, min(c) AS lo, max(c) AS hi, (SELECT count(DISTINCT k) FROM ({BOUGHT.format(key='p_name')})) AS d FROM (SELECT i, count(*) AS c FROM ({BOUGHT.format(key='p_name')}) GROUP BY i)",
    [
        ("$", "O", "tuple", "n", "NULL", "3", "3", "0"), ("$#0", "O", "tuple", "n", "n", "3", "3", "0"), ("$#0.custkey", "R", "value", "n", "n", "0", "0", "0"),
        ("$#0.segment", "S", "value", "n", "n", "0", "0", "0"), ("$#0.counts", "O", "collection", "n", "n", "lo", "hi", "d"), ("$#0.counts.*", "R", "value", "k", "n", "0", "0", "0"),
    ],
)
ORACLES["schema_nodes_W5"] = _nodes(
    "SELECT count(*) AS n, count(DISTINCT source) AS s, count(DISTINCT doc_id % 7) AS k, count(DISTINCT doc_id % 50) AS u FROM documents",
    [
        ("$", "O", "tuple", "n", "NULL", "4", "4", "0"), ("$#0", "O", "tuple", "n", "n", "4", "4", "0"), ("$#0.doc_id", "R", "value", "n", "n", "0", "0", "0"), ("$#0.lang", "S", "value", "n", "n", "0", "0", "0"),
        ("$#0.signatures", "O", "collection", "n", "n", "1", "1", "s"), ("$#0.signatures.*", "O", "collection", "n", "n", "1", "1", "k"), ("$#0.signatures.*.*", "S", "value", "n", "n", "0", "0", "0"),
        ("$#0.users", "O", "collection", "n", "n", "1", "1", "u"), ("$#0.users.*", "R", "value", "n", "n", "0", "0", "0"),
    ],
)
_TABLES = ("customer", "orders", "lineitem", "part", "supplier", "nation")
for _name, _truths in (("cover_merge", 1), ("single", 6)):
    ORACLES[f"{_name}_W8"] = " UNION ALL ".join(f"SELECT '{t}' AS truth, 1::BIGINT AS n_entities, {_truths}::BIGINT AS n_truths, count(*) AS n, count(*)::HUGEINT::BIGINT AS n_admitted FROM {t}" for t in _TABLES)
ORACLES["recall_exact_types_W3k_1"] = ORACLES["recall_exact_types_W3k_10"] = f"""WITH b AS ({BOUGHT.format(key='l_partkey')}), s AS (SELECT i, string_agg(k::VARCHAR, ',' ORDER BY k) AS ks, {_bucket('i')} AS u FROM b GROUP BY i)
  SELECT round(avg((ks IN (SELECT ks FROM s WHERE u < FRACTION))::INT), 6) AS recall FROM s WHERE u >= 900"""
for _n, _f in (("1", "10"), ("10", "100")):
    ORACLES[f"recall_exact_types_W3k_{_n}"] = ORACLES[f"recall_exact_types_W3k_{_n}"].replace("FRACTION", _f)
ORACLES["first_types"] = """WITH t AS (SELECT DISTINCT least((day(ts) - 1) // 5, 99) AS b, min(strftime(ts, '%Y-%m-%d')) OVER (PARTITION BY (day(ts) - 1) // 5) AS day FROM events)
  SELECT day, count(*) AS fresh, sum(count(*)) OVER (ORDER BY day)::BIGINT AS total FROM t GROUP BY day"""
ORACLES["dense_vectors"] = (
    _with("W9b")
    + ", f AS (SELECT path, count(*) AS n FROM nodes WHERE path <> '$' GROUP BY path), v AS (SELECT doc, list(path) AS l FROM nodes GROUP BY doc), b AS (SELECT v.doc, string_agg(CASE WHEN list_contains(v.l, f.path) THEN '1' ELSE '0' END, '' ORDER BY f.n DESC, f.path) AS bits FROM v, f GROUP BY v.doc) SELECT bits, count(*) AS n FROM b GROUP BY bits"
)
for _name, _truths in (("cover_merge", 1), ("single", 5)):
    ORACLES[f"{_name}_W2"] = f"SELECT event_type AS truth, 1::BIGINT AS n_entities, {_truths}::BIGINT AS n_truths, count(*) AS n, count(*)::HUGEINT::BIGINT AS n_admitted FROM events GROUP BY event_type"
# records that key merge and the full method learn from: both admit all of them
ORACLES["runtime_W2"] = f"""SELECT 'W2' AS workload, a AS algorithm, f AS fraction, count(*) AS records, count(*) AS admitted
  FROM events, (VALUES ('key_merge'), ('cover_merge')) x(a), (VALUES (0.5::DOUBLE), (1.0::DOUBLE)) y(f) WHERE {_bucket('event_id')} < 1000 * f GROUP BY ALL"""
ORACLES["recall_key_merge_W3k_1"] = recall_key_merge(0.01)
ORACLES["recall_key_merge_W3k_10"] = recall_key_merge(0.1)
ORACLES["recall_cover_merge_W3k_1"] = ORACLES["recall_cover_merge_W3k_10"] = ORACLES["recall_cover_merge_W5_1"] = "SELECT 1.0::DOUBLE AS recall"
ORACLES["recall_key_merge_W5_1"] = f"""WITH s AS (SELECT doc_id, source, doc_id % 7 AS k, doc_id % 50 AS u, {_bucket('doc_id')} AS b FROM documents), t AS (SELECT * FROM s WHERE b < 10),
  test AS (SELECT EXISTS (SELECT 1 FROM t WHERE t.source = s.source AND t.k = s.k) AND EXISTS (SELECT 1 FROM t WHERE t.u = s.u) AS ok FROM s WHERE b >= 900) SELECT round(avg(ok::INT), 6) AS recall FROM test"""
ORACLES["schema_entropy_W3"] = f"WITH b AS ({BOUGHT.format(key='p_name')}) SELECT a AS algorithm, count(DISTINCT k)::DOUBLE AS entropy FROM b, (VALUES ('key_merge'), ('cover_merge')) v(a) GROUP BY a"
ORACLES["validate_examples"] = "SELECT * FROM (VALUES (0::BIGINT, true, true), (1, true, true), (2, false, true), (3, false, true)) v(id, cover_merge, key_merge)"
ORACLES["jaccard_example"] = (
    _with("W2")
    + """, k AS (SELECT DISTINCT event_type AS t, path FROM nodes JOIN events ON doc = event_id WHERE path <> '$'), c AS (SELECT t, count(*) AS n FROM k GROUP BY t)
  SELECT x.t AS a, y.t AS b, round((SELECT count(*) FROM k p JOIN k q ON p.path = q.path WHERE p.t = x.t AND q.t = y.t) / (x.n + y.n - (SELECT count(*) FROM k p JOIN k q ON p.path = q.path WHERE p.t = x.t AND q.t = y.t)), 6) AS jaccard FROM c x JOIN c y ON x.t < y.t"""
)
_flags = " UNION ALL ".join(f"SELECT avg(((p_partkey * {2 * j + 3} + {j * j} + p_partkey // 8) % {(3, 4, 5, 7)[j % 4]} = 0)::INT) AS p FROM part" for j in range(10))
ORACLES["record_need"] = f"WITH f AS ({_flags}) SELECT count(*) AS options, round(1 / product(p), 3) AS expected, round(ln(0.5) / ln(1 - product(p)), 0) AS even_chance FROM f WHERE p > 0 AND p < 1"
ORACLES["cover_example"] = """SELECT CASE WHEN o_orderkey % 4 = 0 THEN 1 ELSE 0 END AS entity, CASE WHEN o_orderkey % 4 = 0 THEN 'ABE' ELSE 'BCDE' END AS keys, CASE WHEN o_orderkey % 4 = 0 THEN 1 ELSE 3 END AS n_clusters, count(*) AS n FROM orders GROUP BY ALL"""
ORACLES["reject_counts"] = "SELECT 'not_json' AS reason, count(*) AS n FROM events WHERE event_id % 53 <> 0 AND (event_id % 50 = 0 OR event_id % 51 = 0)"
ORACLES["drift_daily"] = "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n, count(*) FILTER ((day(ts) - 1) // 5 > 0)::HUGEINT::BIGINT AS rejected FROM events GROUP BY 1"
ORACLES["stream_key_merge"] = key_merge_nodes("W1")
ORACLES["types_by_shredder"] = _typed("W2") + "SELECT count(DISTINCT type_key) AS n_types, 0::BIGINT AS n_differ FROM typed"
ORACLES["rel_top_k"] = "SELECT o_custkey, o_orderkey, o_totalprice, rank FROM (SELECT *, row_number() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC, o_orderkey)::INT AS rank FROM orders) WHERE rank <= 3"
ORACLES["rel_rollup"] = "SELECT o_orderstatus, o_orderpriority, count(*) AS n, grouping(o_orderstatus, o_orderpriority) AS level FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)"
ORACLES["rel_cube"] = "SELECT l_returnflag, l_linestatus, count(*) AS n, grouping(l_returnflag, l_linestatus) AS level FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)"
ORACLES["rel_pivot"] = "SELECT user_id, count(*) FILTER (event_type = 'click') AS click, count(*) FILTER (event_type = 'error') AS error FROM events GROUP BY user_id"
ORACLES["rel_semi"] = "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderkey IN (SELECT l_orderkey FROM lineitem) GROUP BY 1"
ORACLES["rel_anti"] = "SELECT o_orderstatus, count(*) AS n FROM orders WHERE o_orderkey NOT IN (SELECT l_orderkey FROM lineitem) GROUP BY 1"
ORACLES["rel_intersect"] = "SELECT l_suppkey AS k FROM lineitem INTERSECT SELECT p_partkey FROM part"
ORACLES["rel_interval_join"] = "SELECT p_partkey, s_suppkey FROM part JOIN supplier ON p_partkey >= s_suppkey * 20 AND p_partkey < s_suppkey * 20 + 15"
ORACLES["rel_containment_join"] = """WITH s AS (SELECT l_orderkey AS k, list_distinct(list(l_suppkey)) AS l FROM lineitem GROUP BY 1), w AS (SELECT k, unnest(l) AS x FROM s)
  SELECT a.k AS a_key, count(*) AS n FROM (SELECT a.k, w.k AS b FROM s a JOIN w ON list_contains(a.l, w.x) WHERE len(a.l) <= 2 GROUP BY a.k, w.k, len(a.l) HAVING count(*) = len(a.l)) a GROUP BY a.k"""
