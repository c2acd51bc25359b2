"""Independent SQL for the queries that SQL can express."""

from __future__ import annotations


GRAMS = "list_distinct([substr({0}, i, 3) FOR i IN range(1, greatest(length({0}) - 2, 1) + 1)])"


def _jaccard(a: str, b: str) -> str:
    return f"len(list_intersect({a}, {b})) / CAST(len(list_distinct(list_concat({a}, {b}))) AS DOUBLE)"


_PAIRS = f"""
WITH n AS (SELECT DISTINCT p_name AS name, {GRAMS.format("lower(p_name)")} AS g FROM part),
p AS (SELECT a.name AS x, b.name AS y, {_jaccard("a.g", "b.g")} AS sim FROM n a JOIN n b ON a.name <= b.name)
SELECT x, y, round(sim, 6) AS sim FROM p WHERE sim >= 0.75
"""

_COLUMNS = {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_name c_nationkey c_acctbal c_mktsegment", "supplier": "s_suppkey s_name s_nationkey s_acctbal",
    "part": "p_partkey p_name p_brand p_type p_size p_retailprice", "orders": "o_orderkey o_custkey o_orderstatus o_totalprice o_orderdate o_orderpriority",
    "lineitem": "l_orderkey l_partkey l_suppkey l_linenumber l_quantity l_extendedprice l_discount l_tax l_returnflag l_linestatus l_shipdate", "events": "event_id ts user_id event_type value props",
    "documents": "doc_id text lang source n_chars", "embeddings": "vec_id embedding label", "pages": "page_id url html", "benchmark": "item_id text", "labels": "doc_id quality toxic", "conversations": "conv_id turn role text",
}
_NATIVE = "attrs(id, source_id, pos, name) AS (VALUES " + ", ".join(f"({n}, '{t}', {i}, '{c}')" for n, (t, i, c) in enumerate((t, i, c) for t, cs in _COLUMNS.items() for i, c in enumerate(cs.split()))) + ")"


def _components(extra: str = "") -> str:
    """Connected components of the similarity graph; extra: more edges."""
    return f"""
WITH RECURSIVE {_NATIVE},
g AS (SELECT id, source_id, name, {GRAMS.format("lower(name)")} AS g FROM attrs),
e0 AS (SELECT a.id AS a, b.id AS b, {_jaccard("a.g", "b.g")} AS sim FROM g a JOIN g b ON a.id < b.id AND a.source_id <> b.source_id),
e1 AS (SELECT a, b FROM e0 WHERE sim >= 0.75 {extra}),
e AS (SELECT a, b FROM e1 UNION SELECT b, a FROM e1),
reach(x, y) AS (SELECT id, id FROM attrs UNION SELECT reach.x, e.b FROM reach JOIN e ON reach.y = e.a),
c AS (SELECT x AS id, min(y) AS ga FROM reach GROUP BY x),
k AS (SELECT ga FROM c GROUP BY ga HAVING count(*) > 1),
m AS (SELECT c.ga AS ga_id, attrs.id AS id, source_id, name, source_id || '.' || name AS f FROM c JOIN k ON c.ga = k.ga JOIN attrs ON attrs.id = c.id)
"""


_NAMED = "SELECT min(f) OVER (PARTITION BY ga_id) AS ga, source_id, name FROM m"
_TUPLES = {
    "supplier": "t AS (SELECT DISTINCT CAST(l_suppkey AS VARCHAR) AS s, CAST(l_partkey AS VARCHAR) AS k FROM lineitem)",
    "user": "t AS (SELECT DISTINCT CAST(user_id AS VARCHAR) AS s, event_type || '|' || props AS k FROM events)",
    "document": "t AS (SELECT DISTINCT source AS s, md5(text) AS k FROM documents)",
    "host": r"t AS (SELECT DISTINCT regexp_extract(url, '^https?://([^/?#]+)', 1) AS s, regexp_extract(url, '^https?://[^/?#]+([^?#]*)', 1) AS k FROM pages)",
}


def _cands(sizes, prefix: str = "") -> str:
    return "cand(c, s) AS (VALUES " + ", ".join(f"({k}, '{prefix}{i}')" for k in sizes for i in range(k)) + ")"


SIZES = (1, 2, 5, 8)


def _scores(kind: str, prefix: str = "", cooperative: str = "true") -> str:
    return f"""
WITH {_TUPLES[kind]}, {_cands(SIZES, prefix)},
src AS (SELECT s, count(*) AS n, {cooperative} AS coop FROM t GROUP BY s),
a AS (SELECT c, sum(n) AS total, coalesce(sum(CASE WHEN coop THEN n END), 0) AS shared, count(CASE WHEN coop THEN 1 END) AS k FROM cand JOIN src USING (s) GROUP BY c),
u AS (SELECT c, count(DISTINCT k) AS n FROM cand JOIN t USING (s) JOIN src USING (s) WHERE coop GROUP BY c),
al AS (SELECT sum(n) AS total FROM src), au AS (SELECT count(DISTINCT k) AS n FROM t JOIN src USING (s) WHERE coop)
SELECT a.c AS cand_id, round(a.total / CAST(al.total AS DOUBLE), 6) AS card,
  round(CASE WHEN a.k = 0 THEN 0.0 ELSE least(1.0, u.n / CAST(au.n AS DOUBLE)) END, 6) AS coverage,
  round(CASE WHEN a.k = 0 THEN 0.0 WHEN a.k = 1 THEN 1.0 ELSE greatest(0.0, least(1.0, (a.k - a.shared / CAST(u.n AS DOUBLE)) / (a.k - 1))) END, 6) AS redundancy
FROM a LEFT JOIN u ON a.c = u.c, al, au
"""


_HASH = "CAST('0x' || substr(md5({0}), 1, 15) AS BIGINT)"
_LOW = "CASE WHEN w = 0 THEN CAST(1 AS BIGINT) << {0} ELSE w & (-w) END"


def _signature(b: int, name: str = "sig") -> str:
    k = (b - 1).bit_length()
    return f"""h AS (SELECT s, {_HASH.format("k")} AS h FROM t), w AS (SELECT s, CAST(h % {b} AS INTEGER) AS bucket, h >> {k} AS w FROM h),
{name} AS (SELECT s, bucket, bit_or({_LOW.format(60 - k)}) AS bits FROM w GROUP BY s, bucket)"""


_ZERO = "bit_count((~bits & (bits + 1)) - 1)"


def _estimate(b: int, correction: str, sizes=SIZES) -> str:
    phi, bias = 0.77351, 1.75
    raw = f"{b / phi!r} * pow(2.0, r / {float(b)!r})"
    less = f"{b / phi!r} * (pow(2.0, r / {float(b)!r}) - pow(2.0, -{bias} * r / {float(b)!r}))"
    linear = f"{float(b)!r} * ln({float(b)!r} / nullif({b} - used, 0))"
    value = {"none": raw, "bias": less, "hybrid": f"CASE WHEN used < {b} AND {linear} < {2.5 * b!r} THEN {linear} ELSE {less} END"}[correction]
    return f"WITH {_TUPLES['supplier']}, {_cands(sizes)}, {_signature(b)}, u AS (SELECT c, bucket, bit_or(bits) AS bits FROM cand JOIN sig USING (s) GROUP BY c, bucket), r AS (SELECT c, CAST(sum({_ZERO}) AS DOUBLE) AS r, count(*) AS used FROM u GROUP BY c) SELECT c AS cand_id, round({value}, 6) AS n_hat FROM r"


_NUMBERS = {
    "acctbal": "ch AS (SELECT CAST(s_suppkey AS VARCHAR) AS s, s_acctbal AS q FROM supplier)",
    "delay": "ch AS (SELECT CAST(l_suppkey AS VARCHAR) AS s, sum(date_diff('day', o_orderdate, l_shipdate)) / CAST(count(l_shipdate) AS DOUBLE) AS q FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY l_suppkey)",
}


def _wsum(name: str, x: str) -> str:
    return f"""WITH {_TUPLES['supplier']}, {_cands(SIZES)}, {_NUMBERS[name]},
src AS (SELECT s, count(*) AS n FROM t GROUP BY s), j AS (SELECT src.s AS s, n, q FROM src JOIN ch USING (s)), e AS (SELECT min(q) AS low, max(q) AS high FROM j)
SELECT c AS cand_id, round(sum(({x}) * n) / (sum(n) * max(high - low)), 6) AS value FROM cand JOIN j USING (s), e GROUP BY c"""


_ENUM = f"""
{_TUPLES['supplier']}, {_NUMBERS['acctbal']},
src AS (SELECT s, CAST(s AS BIGINT) AS i, count(*) AS n FROM t WHERE CAST(s AS BIGINT) < 12 GROUP BY s),
e AS (SELECT min(q) AS low, max(q) AS high FROM src JOIN ch USING (s)),
sets AS (SELECT c FROM range(1, 4096) AS r(c) WHERE bit_count(c) <= 4),
mem AS (SELECT c, s, i, n, q FROM sets JOIN src ON ((c >> i) & 1) = 1 JOIN ch USING (s)),
un AS (SELECT c, count(DISTINCT k) AS u FROM mem JOIN t USING (s) GROUP BY c),
al AS (SELECT sum(n) AS total FROM src), au AS (SELECT count(DISTINCT k) AS u FROM t JOIN src USING (s)),
sc AS (SELECT mem.c AS c, sum(n) / CAST(max(al.total) AS DOUBLE) AS card, max(un.u) / CAST(max(au.u) AS DOUBLE) AS coverage,
  CASE WHEN count(*) = 1 THEN 1.0 ELSE greatest(0.0, least(1.0, (count(*) - sum(n) / CAST(max(un.u) AS DOUBLE)) / (count(*) - 1))) END AS redundancy,
  sum((q - low) * n) / (sum(n) * max(high - low)) AS acctbal, string_agg(s, ',' ORDER BY i) AS sources
  FROM mem JOIN un ON mem.c = un.c, al, au, e GROUP BY mem.c)
"""
_W = {"card": 0.25 / 0.75, "coverage": 0.2 / 0.75, "redundancy": 0.15 / 0.75, "acctbal": 0.15 / 0.75}
_Q = " + ".join(f"{w!r} * {c}" for c, w in _W.items())


def _best(where: str = "true") -> str:
    return f"WITH {_ENUM} SELECT sources, round({_Q}, 6) AS q FROM sc WHERE {where} ORDER BY round({_Q}, 6) DESC, c LIMIT 1"


def _sweep() -> str:
    parts = []
    for i in range(1, 11):
        w, rest = i / 10, (1 - i / 10) / 3
        q = f"{w!r} * card + {rest!r} * coverage + {rest!r} * redundancy + {rest!r} * acctbal"
        parts.append(f"SELECT CAST({w!r} AS DOUBLE) AS w, c, sources, card, round({q}, 6) AS q FROM sc")
    return f"WITH {_ENUM}, x AS ({' UNION ALL '.join(parts)}) SELECT w, sources, round(card, 6) AS card FROM (SELECT *, row_number() OVER (PARTITION BY w ORDER BY q DESC, c) AS n FROM x) WHERE n = 1"


_TOP = """top AS (SELECT * FROM (SELECT l_suppkey, p_name, cents, CAST(row_number() OVER (PARTITION BY l_suppkey ORDER BY cents DESC, p_name) AS INTEGER) AS pos
  FROM (SELECT l_suppkey, p_name, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_suppkey, p_name)) WHERE pos <= 5)"""


def _unpivot(body: str) -> str:
    return f"WITH z AS ({body}) SELECT cand_id, 'card' AS qef, card AS value FROM z UNION ALL SELECT cand_id, 'coverage', coverage FROM z UNION ALL SELECT cand_id, 'redundancy', redundancy FROM z"


def _overlap() -> str:
    columns = {"orders.o_custkey": ("orders", "o_custkey"), "customer.c_custkey": ("customer", "c_custkey"), "lineitem.l_suppkey": ("lineitem", "l_suppkey"), "supplier.s_suppkey": ("supplier", "s_suppkey"), "lineitem.l_partkey": ("lineitem", "l_partkey"), "part.p_partkey": ("part", "p_partkey")}
    union = " UNION ALL ".join(f"SELECT DISTINCT '{n}' AS col, CAST({c} AS VARCHAR) AS v FROM {t} WHERE {c} IS NOT NULL" for n, (t, c) in columns.items())
    return f"WITH v AS ({union}), n AS (SELECT col, count(*) AS n FROM v GROUP BY col), b AS (SELECT l.col AS x, r.col AS y, count(*) AS n_both FROM v l JOIN v r ON l.v = r.v AND l.col < r.col GROUP BY l.col, r.col) SELECT x, y, n_both, round(n_both / CAST(nx.n + ny.n - n_both AS DOUBLE), 6) AS sim FROM b JOIN n nx ON nx.col = x JOIN n ny ON ny.col = y"


def _char() -> str:
    x = "(CASE WHEN high = low THEN 1.0 ELSE (q - low) / (high - low) END)"
    return f"WITH {_TUPLES['supplier']}, {_cands(SIZES)}, {_NUMBERS['acctbal']}, j AS (SELECT DISTINCT t.s AS s, q FROM t JOIN ch USING (s)), e AS (SELECT min(q) AS low, max(q) AS high FROM j), r AS (SELECT c, {x} AS x FROM cand JOIN j USING (s), e) " + " UNION ALL ".join(f"SELECT c AS cand_id, '{n}' AS how, round({f}(x), 6) AS value FROM r GROUP BY c" for n, f in (("mean", "avg"), ("min", "min"), ("max", "max")))


SQL = {
    "attr_catalog": f"WITH {_NATIVE} SELECT source_id, pos, name FROM attrs",
    "name_grams": f"SELECT p_name, unnest({GRAMS.format('lower(p_name)')}) AS gram FROM (SELECT DISTINCT p_name FROM part)",
    "name_similarity_pairs": _PAIRS, "similarity_prefix_join": _PAIRS, "sql_functions": _PAIRS,
    "similarity_edit": "WITH n AS (SELECT DISTINCT p_name AS name FROM part), p AS (SELECT a.name AS x, b.name AS y, 1 - levenshtein(a.name, b.name) / CAST(greatest(length(a.name), length(b.name)) AS DOUBLE) AS sim FROM n a JOIN n b ON a.name <= b.name) SELECT x, y, round(sim, 6) AS sim FROM p WHERE sim >= 0.8",
    "value_overlap_columns": _overlap(),
    "match_native": _components() + _NAMED, "match_native_rounds": _components() + _NAMED, "match_native_unpruned": _components() + _NAMED, "match_components": _components() + _NAMED,
    "match_native_quality": _components() + "SELECT count(*) AS n_gas, CAST(sum(n) AS BIGINT) AS n_attributes, round(avg(q), 6) AS f1 FROM (SELECT m1.ga_id, max(sim) AS q, count(DISTINCT m1.id) + 1 AS n FROM m m1 JOIN e0 ON e0.a = m1.id JOIN m m2 ON m2.id = e0.b AND m1.ga_id = m2.ga_id GROUP BY m1.ga_id)",
    "match_bridged": _components("UNION SELECT d.id, p.id FROM attrs d, attrs p WHERE d.source_id = 'documents' AND d.name = 'text' AND p.source_id = 'pages' AND p.name = 'html'") + _NAMED,
    "match_literal_retire": "SELECT * FROM (VALUES ('benchmark.text', 'benchmark', 'text'), ('benchmark.text', 'conversations', 'text'), ('benchmark.text', 'documents', 'text'), ('customer.c_nationkey', 'customer', 'c_nationkey'), ('customer.c_nationkey', 'nation', 'n_nationkey'), ('customer.c_nationkey', 'supplier', 's_nationkey')) AS v(ga, source_id, name)",
    "match_flag_stop": "WITH a AS (SELECT lower(lang) AS name, count(DISTINCT source) AS n FROM documents WHERE text <> '' AND lang <> '' GROUP BY lower(lang)), c AS (SELECT i, n, (n + (CAST(1 AS BIGINT) << i) - 1) >> i AS c FROM a, range(0, 40) t(i)), k AS (SELECT min(i) AS i FROM range(0, 40) t(i) WHERE i NOT IN (SELECT i FROM c WHERE c > 1 AND c % 2 = 1)) SELECT 'fixpoint' AS stop, count(*) AS n_gas, CASE WHEN count(*) > 0 THEN CAST(1 AS DOUBLE) END AS f1 FROM a WHERE n > 1 UNION ALL SELECT 'flag', CAST(coalesce(sum(c), 0) AS BIGINT), CASE WHEN count(*) > 0 THEN CAST(1 AS DOUBLE) END FROM c WHERE n > 1 AND i = (SELECT i + 1 FROM k)",
    "match_example": 'SELECT * FROM (VALUES (\'free\', \'customer.c_custkey,orders.o_custkey\'), (\'free\', \'documents.doc_id,labels.doc_id\'), (\'bridged\', \'customer.c_custkey,documents.doc_id,labels.doc_id,orders.o_custkey\')) AS v("case", members)',
    "ga_listing": _components() + "SELECT string_agg(f, ',' ORDER BY f) AS members FROM m GROUP BY ga_id",
    "mediated_union_view": "SELECT 'customer' AS source_id, c_nationkey AS nationkey, round(c_acctbal, 6) AS acctbal FROM customer UNION ALL SELECT 'supplier', s_nationkey, round(s_acctbal, 6) FROM supplier",
    "ga_validity": "SELECT p_name AS ga_id, CAST(l_suppkey AS VARCHAR) AS source_id, count(DISTINCT l_partkey) AS n FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY p_name, l_suppkey HAVING count(DISTINCT l_partkey) > 1",
    "schema_validity": "WITH v(ga_id, attr_id, source_id) AS (VALUES (1, 10, 'a'), (1, 11, 'a'), (2, 10, 'a'), (2, 20, 'b'), (3, 30, 'c')), s(source_id) AS (VALUES ('a'), ('b'), ('c'), ('d')) SELECT 'one attribute a source' AS rule, CAST(ga_id AS VARCHAR) AS detail FROM v GROUP BY ga_id, source_id HAVING count(DISTINCT attr_id) > 1 UNION ALL SELECT 'disjoint', CAST(attr_id AS VARCHAR) FROM v GROUP BY attr_id HAVING count(DISTINCT ga_id) > 1 UNION ALL SELECT 'spans', source_id FROM s WHERE source_id NOT IN (SELECT source_id FROM v)",
    "subsumption": "WITH a(g, x) AS (VALUES (1, 10), (1, 20), (2, 30), (3, 40), (3, 50)), b(g, x) AS (VALUES (7, 10), (7, 20), (7, 30), (8, 40), (9, 50)) SELECT DISTINCT g AS ga_id FROM a WHERE NOT EXISTS (SELECT 1 FROM (SELECT a2.g AS g, b.g AS h, count(*) AS k FROM a a2 JOIN b ON a2.x = b.x GROUP BY a2.g, b.g) c JOIN (SELECT g, count(*) AS n FROM a GROUP BY g) d ON c.g = d.g WHERE c.g = a.g AND c.k = d.n)",
    **{f"cardinality_{name}": f"WITH {_TUPLES[kind]} SELECT s AS source_id, count(*) AS cardinality FROM t GROUP BY s" for name, kind in (("suppliers", "supplier"), ("users", "user"), ("documents", "document"), ("hosts", "host"))},
    "data_qefs_exact": _scores("supplier"), "data_qefs_users": _scores("user"), "data_qefs_documents": _scores("document", "src"), "uncooperative_qefs": _scores("supplier", "", "CAST(s AS BIGINT) % 2 = 1"),
    "pcsa_signature": f"WITH {_TUPLES['supplier']}, {_signature(64)} SELECT s AS source_id, bucket, bits FROM sig", "pcsa_basic": f"WITH {_TUPLES['supplier']}, {_signature(1)} SELECT s AS source_id, bucket, bits FROM sig",
    "pcsa_fold": f"WITH {_TUPLES['supplier']}, {_signature(64)} SELECT s AS source_id, bucket, bits FROM sig",
    "pcsa_multihash": f"WITH {_TUPLES['supplier']}, w AS (SELECT s, CAST(i AS INTEGER) AS bucket, {_HASH.format(chr(40) + 'CAST(i AS VARCHAR) || ' + chr(39) + ':' + chr(39) + ' || k' + chr(41))} AS w FROM t, range(0, 8) AS r(i)) SELECT s AS source_id, bucket, bit_or({_LOW.format(60)}) AS bits FROM w GROUP BY s, bucket",
    "pcsa_union": f"WITH {_TUPLES['supplier']}, {_cands(SIZES)}, {_signature(64)} SELECT c AS cand_id, bucket, bit_or(bits) AS bits FROM cand JOIN sig USING (s) GROUP BY c, bucket",
    "pcsa_estimate_raw": _estimate(256, "none"), "pcsa_estimate_bias": _estimate(256, "bias"), "pcsa_estimate": _estimate(256, "hybrid"),
    "pcsa_error": f"WITH est AS ({_estimate(4096, 'hybrid', range(1, 11)).replace('round(', '(').replace(', 6) AS n_hat', ') AS n_hat')}), {_TUPLES['supplier']}, {_cands(range(1, 11))}, ex AS (SELECT c AS cand_id, count(DISTINCT k) AS n FROM cand JOIN t USING (s) GROUP BY c), e AS (SELECT abs(n_hat - n) / n AS e FROM est JOIN ex USING (cand_id)) SELECT count(*) AS n, round(max(e), 6) AS worst, max(e) <= 0.07 AS within FROM e",
    **{f"approx_distinct_{k}": f"WITH {_cands(SIZES)} SELECT DISTINCT CAST(c AS BIGINT) AS cand_id, true AS within FROM cand" for k in ("hll", "theta")},
    "similarity_combined": f"WITH n AS (SELECT DISTINCT p_name AS name, {GRAMS.format('lower(p_name)')} AS g, list_distinct(string_split(lower(p_name), ' ')) AS w FROM part), p AS (SELECT a.name AS x, b.name AS y, greatest({_jaccard('a.g', 'b.g')}, {_jaccard('a.w', 'b.w')}) AS sim FROM n a JOIN n b ON a.name <= b.name) SELECT x, y, round(sim, 6) AS sim FROM p WHERE sim >= 0.75",
    "gold_native_pairs": _components() + r", gold AS (SELECT id, CASE WHEN name IN ('doc_id', 'text') THEN name WHEN regexp_matches(name, '_(custkey|suppkey|partkey|orderkey|nationkey|regionkey|acctbal)$') THEN regexp_extract(name, '_(\w+)$', 1) END AS concept FROM attrs), p AS (SELECT x.id AS a, y.id AS b FROM m x JOIN m y ON x.ga_id = y.ga_id AND x.id < y.id), q AS (SELECT x.id AS a, y.id AS b FROM gold x JOIN gold y ON x.concept = y.concept AND x.id < y.id) SELECT (SELECT count(*) FROM p) AS n_found, (SELECT count(*) FROM q) AS n_gold, (SELECT count(*) FROM p JOIN q ON p.a = q.a AND p.b = q.b) AS n_both",
    "top_cardinality_subset": f"WITH {_ENUM}, top AS (SELECT i FROM src ORDER BY n DESC, s LIMIT 4), mask AS (SELECT CAST(sum(CAST(1 AS BIGINT) << i) AS BIGINT) AS c FROM top) SELECT sources, round({_Q}, 6) AS q FROM sc JOIN mask ON sc.c = mask.c",
    "bitmap_union_exact": f"WITH {_TUPLES['supplier']}, {_cands(SIZES)} SELECT c AS cand_id, count(DISTINCT k) AS n FROM cand JOIN t USING (s) GROUP BY c",
    "leave_one_out": f"WITH {_TUPLES['supplier']}, {_cands((3, 5))}, {_signature(16)}, b AS (SELECT DISTINCT c, bucket FROM cand JOIN sig USING (s)), x AS (SELECT cand.c AS c, cand.s AS s, b.bucket AS bucket FROM cand JOIN b ON cand.c = b.c) SELECT x.c AS cand_id, x.s AS source_id, x.bucket AS bucket, coalesce(bit_or(sig.bits), 0) AS bits FROM x JOIN cand o ON o.c = x.c LEFT JOIN sig ON sig.s = o.s AND sig.bucket = x.bucket AND o.s <> x.s GROUP BY x.c, x.s, x.bucket",
    "pairwise_overlap": f"WITH {_TUPLES['supplier']} SELECT l.s AS s1, r.s AS s2, count(*) AS n_common FROM t l JOIN t r ON l.k = r.k AND l.s < r.s GROUP BY l.s, r.s",
    "wsum_acctbal": _wsum("acctbal", "q - low"), "wsum_delay_lower": _wsum("delay", "high - q"), "char_aggregates": _char(),
    "best_subset_data_qefs": _best(), "constrained_best_subset": _best("(c & 3) = 3"), "weight_sweep_card": _sweep(),
    **{f"{m}_best_subset": _best() for m in ("tabu", "local", "anneal", "swarm")}, "tabu_constrained_subset": _best("(c & 3) = 3"),
    "running_best_trace": f"WITH {_ENUM} SELECT c AS cand_id, round(max({_Q}) OVER (ORDER BY c ROWS UNBOUNDED PRECEDING), 6) AS best FROM sc",
    "top_attributes_per_source": f"WITH {_TOP} SELECT l_suppkey, p_name, cents, pos FROM top",
    "tuple_sets_ops": "WITH a AS (SELECT DISTINCT CAST(l_partkey AS VARCHAR) AS tuple_key FROM lineitem WHERE l_suppkey = 0), b AS (SELECT DISTINCT CAST(l_partkey AS VARCHAR) AS tuple_key FROM lineitem WHERE l_suppkey = 1) SELECT 'union' AS op, tuple_key FROM (SELECT * FROM a UNION SELECT * FROM b) UNION ALL SELECT 'both', tuple_key FROM (SELECT * FROM a INTERSECT SELECT * FROM b) UNION ALL SELECT 'first only', tuple_key FROM (SELECT * FROM a EXCEPT SELECT * FROM b)",
    "coverage_rollup_region": "SELECT n_regionkey, n_nationkey, count(DISTINCT l_partkey) AS n_parts FROM lineitem JOIN supplier ON l_suppkey = s_suppkey JOIN nation ON s_nationkey = n_nationkey GROUP BY ROLLUP (n_regionkey, n_nationkey)",
    "coverage_cube_events": "SELECT event_type, month, count(DISTINCT props) AS n_props FROM (SELECT event_type, strftime(ts, '%Y-%m') AS month, props FROM events) GROUP BY CUBE (event_type, month)",
    "score_unpivot": _unpivot(_scores("supplier")),
    "score_pivot": f"SELECT qef, " + ", ".join(f"max(CASE WHEN cand_id = {k} THEN value END) AS s{k}" for k in SIZES) + f" FROM ({_unpivot(_scores('supplier'))}) GROUP BY qef",
    "asof_characteristic": "SELECT event_id, round(last_value, 6) AS last_value FROM (SELECT p.event_id AS event_id, e.value AS last_value, row_number() OVER (PARTITION BY p.event_id ORDER BY e.ts DESC NULLS LAST, e.event_id DESC) AS n FROM (SELECT * FROM events WHERE event_type = 'purchase') p LEFT JOIN events e ON e.user_id = p.user_id AND e.ts < p.ts) WHERE n = 1",
    "interval_join_events": "SELECT a.event_id AS signup_id, b.event_id AS error_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'signup' AND b.event_type = 'error'",
    "sources_with_match": _components() + "SELECT DISTINCT source_id FROM m", "sources_without_match": _components() + "SELECT DISTINCT source_id FROM attrs WHERE source_id NOT IN (SELECT source_id FROM m)",
    "cardinality_quantiles": f"WITH {_TUPLES['supplier']}, n AS (SELECT count(*) AS n FROM t GROUP BY s) SELECT round(quantile_cont(n, 0.1), 3) AS p10, round(quantile_cont(n, 0.5), 3) AS p50, round(quantile_cont(n, 0.9), 3) AS p90 FROM n",
    "json_props_elements": "SELECT 'k' AS element, count(*) AS n FROM events WHERE props LIKE '%\"k\"%'",
    "lateral_top_parts": "SELECT l_suppkey AS s_suppkey, l_partkey, cents FROM (SELECT l_suppkey, l_partkey, cents, row_number() OVER (PARTITION BY l_suppkey ORDER BY cents DESC, l_partkey) AS n FROM (SELECT l_suppkey, l_partkey, CAST(sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS BIGINT) AS cents FROM lineitem GROUP BY l_suppkey, l_partkey)) JOIN supplier ON l_suppkey = s_suppkey WHERE n <= 3",
    "full_outer_solution_diff": f"WITH {_ENUM}, f AS (SELECT c FROM sc ORDER BY round({_Q}, 6) DESC, c LIMIT 1), k AS (SELECT c FROM sc WHERE (c & 3) = 3 ORDER BY round({_Q}, 6) DESC, c LIMIT 1) SELECT src.s AS source_id, ((f.c >> i) & 1) = 1 AS in_free, ((k.c >> i) & 1) = 1 AS in_constrained FROM src, f, k WHERE (((f.c | k.c) >> i) & 1) = 1",
    "trace_delta": f"WITH {_ENUM}, b AS (SELECT CAST(bit_count(c) AS INTEGER) AS n, max({_Q}) AS q FROM sc GROUP BY 1) SELECT n, round(q, 6) AS q, round(q - lag(q) OVER (ORDER BY n), 6) AS gain FROM b",
    "cardinality_ntile": f"WITH {_TUPLES['supplier']}, n AS (SELECT s, count(*) AS n FROM t GROUP BY s) SELECT s AS source_id, CAST(ntile(4) OVER (ORDER BY n, s) AS INTEGER) AS quartile FROM n",
    "url_hosts": "SELECT regexp_extract(url, '^https?://([^/?#]+)', 1) AS host, count(*) AS n_pages FROM pages GROUP BY 1",
    "coverage_grouping_sets": "SELECT event_type, day, count(DISTINCT props) AS n_props FROM (SELECT event_type, strftime(ts, '%Y-%m-%d') AS day, props FROM events) GROUP BY GROUPING SETS ((event_type), (day), ())",
    "stream_signature": f"WITH {_TUPLES['user']}, {_signature(16)} SELECT s AS source_id, bucket, bits FROM sig",
    "stream_window_coverage": "SELECT strftime(ts, '%Y-%m-%d') AS day, count(*) AS n_events FROM events GROUP BY 1",
}
