"""SQL for the queries of more_queries, and for queries whose SQL came later."""

from __future__ import annotations

import math

from .oracles import _COLUMNS, _ENUM, _HASH, _NATIVE, _NUMBERS, _PAIRS, _Q, _TUPLES, _W, _ZERO, GRAMS, SIZES, _cands, _components, _jaccard, _scores, _signature, _wsum


def _at(theta: float, extra: str = "") -> str:
    return _components(extra).replace("sim >= 0.75", f"sim >= {theta!r}")


_TIED = "UNION SELECT d.id, p.id FROM attrs d, attrs p WHERE d.source_id = 'documents' AND d.name = 'text' AND p.source_id = 'pages' AND p.name = 'html'"
_MEMBERS = "list_aggregate(list_sort(list(f)), 'string_agg', ',')"
_GOLD = r"gold AS (SELECT id, CASE WHEN name IN ('doc_id', 'text') THEN name WHEN regexp_matches(name, '_(custkey|suppkey|partkey|orderkey|nationkey|regionkey|acctbal)$') THEN regexp_extract(name, '_(\w+)$', 1) END AS concept FROM attrs)"


def _theta_sweep() -> str:
    parts = []
    for i, theta in enumerate((0.75, 0.8, 0.9)):
        body = _at(theta) + f"SELECT {theta!r}::DOUBLE AS theta, count(*) AS n_gas, CAST(sum(n) AS BIGINT) AS n_attributes, round(avg(q), 6) AS f1 FROM (SELECT m1.ga_id, max(sim) AS q, max(z.n) AS n FROM m m1 JOIN e0 ON e0.a = m1.id JOIN m m2 ON m2.id = e0.b AND m1.ga_id = m2.ga_id JOIN (SELECT ga_id, count(*) AS n FROM m GROUP BY ga_id) z ON z.ga_id = m1.ga_id GROUP BY m1.ga_id)"
        parts.append(f"SELECT * FROM ({body}) AS part{i}")
    return " UNION ALL ".join(parts)


def _bridged_quality() -> str:
    return _at(0.75, _TIED) + f""", z AS (SELECT ga_id, {_MEMBERS} AS members, count(*) AS n_attributes, bool_or(f = 'pages.html') AS from_constraint FROM m GROUP BY ga_id),
q AS (SELECT m1.ga_id AS ga_id, max(sim) AS quality FROM m m1 JOIN e0 ON e0.a = m1.id JOIN m m2 ON m2.id = e0.b AND m1.ga_id = m2.ga_id GROUP BY m1.ga_id)
SELECT members, n_attributes, from_constraint, round(quality, 6) AS quality FROM z JOIN q USING (ga_id)"""


def _compound() -> str:
    grams = lambda x: f"list_distinct(flatten([list_distinct([substr(n, i, 3) FOR i IN range(1, greatest(length(n) - 2, 1) + 1)]) FOR n IN {x}]))"
    return f"""WITH {_NATIVE}, e AS (SELECT source_id, [arg_min(name, pos), arg_max(name, pos)] AS ns FROM attrs GROUP BY source_id), g AS (SELECT source_id, {grams('ns')} AS g FROM e)
SELECT a.source_id AS x, b.source_id AS y, round({_jaccard('a.g', 'b.g')}, 6) AS sim FROM g a JOIN g b ON a.source_id < b.source_id"""


_START = "coalesce(list_max([CASE WHEN substr(a.name, 1, i) = substr(b.name, 1, i) THEN least(i, length(a.name)) ELSE 0 END FOR i IN range(1, greatest(length(a.name), length(b.name)) + 1)]), 0)"


def _hook() -> str:
    return f"""WITH n AS (SELECT DISTINCT p_name AS name FROM part), p AS (SELECT a.name AS x, b.name AS y, {_START} / CAST(greatest(length(a.name), length(b.name)) AS DOUBLE) AS sim FROM n a JOIN n b ON a.name < b.name)
SELECT x, y, round(sim, 6) AS sim FROM p WHERE sim >= 0.75"""


def _mean() -> str:
    sim = f"(2 * ({_jaccard('a.g', 'b.g')}) + (1 - levenshtein(a.name, b.name) / CAST(greatest(length(a.name), length(b.name)) AS DOUBLE))) / 3"
    return f"WITH n AS (SELECT DISTINCT p_name AS name, {GRAMS.format('lower(p_name)')} AS g FROM part), p AS (SELECT a.name AS x, b.name AS y, {sim} AS sim FROM n a JOIN n b ON a.name <= b.name) SELECT x, y, round(sim, 6) AS sim FROM p WHERE sim >= 0.7"


def _integrated() -> str:
    """Values of each column that shares a GA with another, counted table by table."""
    counts = " UNION ALL ".join(f"SELECT '{t}' AS source_id, '{c}' AS name, count({c}) AS n_values FROM {t}" for t, cs in _COLUMNS.items() for c in cs.split())
    return _components() + f", cnt AS ({counts}), named AS (SELECT min(f) OVER (PARTITION BY ga_id) AS ga, source_id, name FROM m) SELECT source_id, ga, n_values FROM named JOIN cnt USING (source_id, name) WHERE n_values > 0"


# Quality functions -----------------------------------------------------------------------------------------------------------


def _registry() -> str:
    return f"""WITH {_TUPLES['supplier']}, {_cands(SIZES)}, {_NUMBERS['acctbal']}, src AS (SELECT s, count(*) AS n FROM t GROUP BY s), j AS (SELECT src.s AS s, n, q FROM src LEFT JOIN ch USING (s)),
e AS (SELECT min(q) AS low, max(q) AS high, max(n) AS top, sum(n) AS total FROM j)
SELECT c AS cand_id, round(sum(n) / CAST(max(total) AS DOUBLE), 6) AS card, round(sum((q - low) * n) / (sum(n) * max(high - low)), 6) AS acctbal, round(min(n) / CAST(max(top) AS DOUBLE), 6) AS smallest FROM cand JOIN j USING (s), e GROUP BY c"""


def _own_qef() -> str:
    return f"WITH {_ENUM}, p AS (SELECT c, avg(CASE WHEN q > 0 THEN 1.0 ELSE 0.0 END) AS positive FROM mem GROUP BY c) SELECT round(max(0.6 * card + 0.4 * positive), 6) AS q FROM sc JOIN p USING (c)"


def _perturbed() -> str:
    parts = []
    for name in _W:
        weights = {n: w * (1.15 if n == name else 1.0) for n, w in _W.items()}
        total = sum(weights.values())
        q = " + ".join(f"{w / total!r} * {n}" for n, w in weights.items())
        parts.append(f"(SELECT '{name}' AS weight, sources, round({q}, 6) AS q FROM sc ORDER BY round({q}, 6) DESC, c LIMIT 1)")
    return f"WITH {_ENUM} " + " UNION ALL ".join(parts)


def _greedy() -> str:
    """Four additions, each the best one; ties by the smaller number, as the sources are sorted as text there."""
    steps = ["g0 AS (SELECT CAST(0 AS BIGINT) AS c, CAST(0 AS DOUBLE) AS q)"]
    for k in range(1, 5):
        steps.append(f"g{k} AS (SELECT sc.c AS c, {_Q} AS q FROM sc, g{k - 1} g WHERE bit_count(sc.c) = {k} AND (sc.c & g.c) = g.c ORDER BY round({_Q}, 10) DESC, CAST(CAST(round(log2(sc.c - g.c)) AS BIGINT) AS VARCHAR) LIMIT 1)")
    return f"WITH {_ENUM}, {', '.join(steps)}, b AS ({' UNION ALL '.join(f'SELECT * FROM g{k}' for k in range(1, 5))}) SELECT sources, round(b.q, 6) AS q FROM b JOIN sc ON sc.c = b.c ORDER BY b.q DESC LIMIT 1"


def _aggregates() -> str:
    x = "(CASE WHEN high = low THEN 1.0 ELSE (q - low) / (high - low) END)"
    kinds = {"mean": "avg(x)", "min": "min(x)", "max": "max(x)", "total": "sum(q) / max(every)", "share": "avg(CASE WHEN q > 0 THEN 1.0 ELSE 0.0 END)"}
    rows = " UNION ALL ".join(f"SELECT c AS cand_id, '{n}' AS how, round({f}, 6) AS value FROM r GROUP BY c" for n, f in kinds.items())
    return f"WITH {_TUPLES['supplier']}, {_cands(SIZES)}, {_NUMBERS['acctbal']}, j AS (SELECT DISTINCT t.s AS s, q FROM t JOIN ch USING (s)), e AS (SELECT min(q) AS low, max(q) AS high, sum(q) AS every FROM j), r AS (SELECT c, q, every, {x} AS x FROM cand JOIN j USING (s), e) {rows}"


def _top_all() -> str:
    """The best of the sets of the one to four largest of all suppliers."""
    return f"""WITH {_TUPLES['supplier']}, {_NUMBERS['acctbal']}, src AS (SELECT s, count(*) AS n FROM t GROUP BY s), top AS (SELECT s, n, row_number() OVER (ORDER BY n DESC, s) AS p FROM src),
e AS (SELECT min(q) AS low, max(q) AS high FROM src JOIN ch USING (s)), mem AS (SELECT m AS c, s, n, q FROM top JOIN ch USING (s), range(1, 5) AS r(m) WHERE p <= m),
un AS (SELECT c, count(DISTINCT k) AS u FROM mem JOIN t USING (s) GROUP BY c), al AS (SELECT sum(n) AS total FROM src), au AS (SELECT count(DISTINCT k) AS u FROM t),
sc AS (SELECT mem.c AS c, sum(n) / CAST(max(al.total) AS DOUBLE) AS card, max(un.u) / CAST(max(au.u) AS DOUBLE) AS coverage,
  CASE WHEN count(*) = 1 THEN 1.0 ELSE greatest(0.0, least(1.0, (count(*) - sum(n) / CAST(max(un.u) AS DOUBLE)) / (count(*) - 1))) END AS redundancy,
  sum((q - low) * n) / (sum(n) * max(high - low)) AS acctbal, string_agg(s, ',' ORDER BY CAST(s AS BIGINT)) AS sources FROM mem JOIN un ON mem.c = un.c, al, au, e GROUP BY mem.c)
SELECT sources, round({_Q}, 6) AS q FROM sc ORDER BY round({_Q}, 6) DESC, sources LIMIT 1"""


# Signatures ------------------------------------------------------------------------------------------------------------------


def _hybrid(b: int, r: str = "r", used: str = "used") -> str:
    phi, bias = 0.77351, 1.75
    less = f"{b / phi!r} * (pow(2.0, {r} / {float(b)!r}) - pow(2.0, -{bias} * {r} / {float(b)!r}))"
    linear = f"{float(b)!r} * ln({float(b)!r} / nullif({b} - {used}, 0))"
    return f"CASE WHEN {used} < {b} AND {linear} < {2.5 * b!r} THEN {linear} ELSE {less} END"


def _by_source(kind: str) -> str:
    return f"WITH {_TUPLES[kind]}, {_signature(256)}, r AS (SELECT s, CAST(sum({_ZERO}) AS DOUBLE) AS r, count(*) AS used FROM sig GROUP BY s), n AS (SELECT s, count(*) AS n FROM t GROUP BY s) SELECT s AS source_id, n AS cardinality, round({_hybrid(256)}, 6) AS n_hat FROM r JOIN n USING (s)"


def _overlap() -> str:
    pairs = ", ".join(f"('{i}', '{i + 1}')" for i in range(9))
    return f"""WITH {_TUPLES['supplier']}, {_signature(256)}, p(s1, s2) AS (VALUES {pairs}),
one AS (SELECT s, CAST(sum({_ZERO}) AS DOUBLE) AS r, count(*) AS used FROM sig GROUP BY s), e AS (SELECT s, {_hybrid(256)} AS n FROM one),
u AS (SELECT s1, s2, bucket, bit_or(bits) AS bits FROM p JOIN sig ON s = s1 OR s = s2 GROUP BY s1, s2, bucket), two AS (SELECT s1, s2, CAST(sum({_ZERO}) AS DOUBLE) AS r, count(*) AS used FROM u GROUP BY s1, s2)
SELECT two.s1 AS s1, two.s2 AS s2, round(greatest(0.0, a.n + b.n - ({_hybrid(256, 'two.r', 'two.used')})), 6) AS n_common FROM two JOIN e a ON a.s = two.s1 JOIN e b ON b.s = two.s2"""


def _sketches() -> str:
    return f"WITH {_TUPLES['supplier']}, {_cands(SIZES)} SELECT c AS cand_id, count(DISTINCT k) AS n, true AS within FROM cand JOIN t USING (s) GROUP BY c"


_DRAWN = """src0 AS (SELECT DISTINCT s FROM t), n0 AS (SELECT count(*) AS n FROM src0),
sz AS (SELECT k * CAST(pow(10, e) AS BIGINT) AS size, d FROM (VALUES (1), (2), (5)) a(k), range(0, 12) b(e), range(0, 3) c(d), n0 WHERE k * pow(10, e) < n UNION ALL SELECT n, 0 FROM n0),
numbered AS (SELECT row_number() OVER (ORDER BY size, d) - 1 AS c, size FROM sz),
cand AS (SELECT c, s FROM (SELECT c, size, s, row_number() OVER (PARTITION BY c ORDER BY md5(CAST(c AS VARCHAR) || ':' || s), s) AS p FROM numbered, src0) WHERE p <= size)"""


def _scores_all(kind: str, prefix: str = "") -> str:
    return _scores(kind, prefix).replace(_cands(SIZES, prefix), _DRAWN)


def _wsum_all() -> str:
    parts = {name: _wsum(name, x).replace(_cands(SIZES), _DRAWN) for name, x in (("acctbal", "q - low"), ("delay", "high - q"))}
    return f"SELECT a.cand_id AS cand_id, a.value AS acctbal, b.value AS delay FROM ({parts['acctbal']}) a JOIN ({parts['delay']}) b ON a.cand_id = b.cand_id"


def _errors(kind: str, corrections: dict[str, str], labelled: bool = False) -> str:
    """Worst error over drawn sets, 4,096 bitmaps; corrections: name -> estimate from r and used."""
    every = " UNION ALL ".join(f"SELECT '{name}' AS correction, abs({value} - n) / n AS error FROM r JOIN ex USING (c)" for name, value in corrections.items())
    head = "correction, " if labelled else ""
    return f"""WITH {_TUPLES[kind]}, {_DRAWN}, {_signature(4096)}, u AS (SELECT c, bucket, bit_or(bits) AS bits FROM cand JOIN sig USING (s) GROUP BY c, bucket),
r AS (SELECT c, CAST(sum({_ZERO}) AS DOUBLE) AS r, count(*) AS used FROM u GROUP BY c), ex AS (SELECT c, count(DISTINCT k) AS n FROM cand JOIN t USING (s) GROUP BY c), e AS ({every})
SELECT {head}count(*) AS n, round(max(error), 6) AS worst, max(error) <= 0.07 AS within FROM e{' GROUP BY correction' if labelled else ''}"""


_RAW = f"{4096 / 0.77351!r} * pow(2.0, r / 4096.0)"
_LESS = f"{4096 / 0.77351!r} * (pow(2.0, r / 4096.0) - pow(2.0, -1.75 * r / 4096.0))"


# Workload --------------------------------------------------------------------------------------------------------------------

_EXPONENT = math.log(100) / math.log(700)


def _drawn(n: int) -> str:
    h = _HASH.format("'mttf:' || s")
    return f"""sf AS (SELECT greatest(0.001::DOUBLE, round(count(*) / 1500000.0::DOUBLE, 4)) AS f FROM orders),
ids AS (SELECT format('s{{:04d}}', i) AS s, i FROM range(0, 700) AS r(i)),
rk AS (SELECT s, i, row_number() OVER (ORDER BY md5(s)) AS k, {h} AS h FROM ids),
src AS (SELECT s, i, greatest(1, CAST(floor(f * 1000000 / pow(CAST(k AS DOUBLE), {_EXPONENT!r})) AS BIGINT)) AS drawn,
  greatest(1.0, 100 + 40 * sqrt(-2 * ln(((h >> 30) + 1) / {float((1 << 30) + 1)!r}::DOUBLE)) * cos({2 * math.pi!r} * ((h & {(1 << 30) - 1}) / {float(1 << 30)!r}::DOUBLE))) AS mttf FROM rk, sf WHERE i < {n}),
d AS (SELECT s, i, unnest(range(1, drawn + 1)) AS j FROM src), dh AS (SELECT s, i, {_HASH.format("s || ':' || CAST(j AS VARCHAR)")} AS h FROM d),
pool AS (SELECT CAST(floor(4000000 * f + 1e-6) AS BIGINT) // 2 AS half FROM sf),
t AS (SELECT DISTINCT s, i, (h & {(1 << 40) - 1}) % half + CASE WHEN i % 2 = 1 AND (h >> 40) % 1000 < 100 THEN half ELSE 0 END AS k, half FROM dh, pool)"""


def _synthetic() -> str:
    return f"WITH {_drawn(100)} SELECT t.s AS source_id, count(*) AS cardinality, CAST(sum(CASE WHEN k >= half THEN 1 ELSE 0 END) AS BIGINT) AS n_special, round(max(mttf), 3) AS mttf FROM t JOIN src ON t.s = src.s GROUP BY t.s"


def _mttf() -> str:
    sets = " UNION ALL ".join(f"SELECT {k}::BIGINT AS c, s FROM ids WHERE i < {k}" for k in (1, 5, 20, 100))
    return f"WITH {_drawn(100)}, n AS (SELECT t.s AS s, count(*) AS n, max(mttf) AS q FROM t JOIN src ON t.s = src.s GROUP BY t.s), e AS (SELECT min(q) AS low, max(q) AS high FROM n), cand AS ({sets}) SELECT c AS cand_id, round(sum((q - low) * n) / (sum(n) * max(high - low)), 5) AS value FROM cand JOIN n USING (s), e GROUP BY c"


# Streams ---------------------------------------------------------------------------------------------------------------------

_SESSIONS = """WITH e AS (SELECT user_id, ts, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
s AS (SELECT user_id, ts, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS k FROM e)
SELECT user_id, strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, count(*) AS n_events FROM s GROUP BY user_id, k"""

SQL = {
    "similarity_minhash_join": _PAIRS,
    "similarity_equality": f"WITH {_NATIVE}, n AS (SELECT DISTINCT CASE WHEN pos % 2 = 0 THEN upper(name) ELSE name END AS name FROM attrs) SELECT a.name AS x, b.name AS y, CAST(1 AS DOUBLE) AS sim FROM n a JOIN n b ON a.name <= b.name AND lower(a.name) = lower(b.name)",
    "similarity_mean": _mean(),
    "similarity_hook": _hook(),
    "similarity_compound": _compound(),
    "theta_join_similarity": f"WITH {_NATIVE}, g AS (SELECT id, source_id, {GRAMS.format('lower(name)')} AS g FROM attrs), e AS (SELECT {_jaccard('a.g', 'b.g')} AS sim FROM g a JOIN g b ON a.id < b.id AND a.source_id <> b.source_id) SELECT floor(sim * 10 + 1e-9) / 10 AS band, count(*) AS n FROM e WHERE sim >= 0.5 GROUP BY 1",
    "theta_sweep": _theta_sweep(),
    "match_bridged_quality": _bridged_quality(),
    "match_dissimilar_constraint": f"WITH {_NATIVE}, g AS (SELECT source_id || '.' || name AS f, {GRAMS.format('lower(name)')} AS g FROM attrs) SELECT b.f || ',' || a.f AS members, round({_jaccard('a.g', 'b.g')}, 6) AS quality FROM g a, g b WHERE a.f = 'orders.o_orderdate' AND b.f = 'lineitem.l_shipdate'",
    "match_null_schema": _components() + ", n AS (SELECT count(DISTINCT ga_id) AS n FROM m), w AS (SELECT unnest(['events', 'orders']) AS pinned) SELECT pinned, CASE WHEN pinned IN (SELECT source_id FROM m) THEN n ELSE 0 END AS n_gas FROM w, n",
    "match_beta": _components() + f"SELECT {_MEMBERS} AS members FROM m GROUP BY ga_id HAVING count(*) >= 3",
    "match_conflict": "SELECT * FROM (VALUES ('one task', CAST(0 AS BIGINT), CAST(0 AS BIGINT)), ('one task', 0, 2), ('one task', 1, 1), ('one task', 1, 3), ('rounds', 0, 0), ('rounds', 0, 2), ('rounds', 1, 1), ('rounds', 1, 3)) AS v(form, ga_id, attr_id)",
    "match_supplier_first_round": "WITH r AS (SELECT l_suppkey, p_name, sum(CAST(round(l_extendedprice * 100) AS BIGINT)) AS cents FROM lineitem JOIN part ON l_partkey = p_partkey GROUP BY l_suppkey, p_name), t AS (SELECT *, row_number() OVER (PARTITION BY l_suppkey ORDER BY cents DESC, p_name) AS k FROM r) SELECT p_name AS name, count(*) AS n_sources FROM t WHERE k <= 5 GROUP BY p_name HAVING count(*) > 1",
    "false_gas": _components() + f", {_GOLD}, z AS (SELECT ga_id, count(DISTINCT concept) = 1 AND count(concept) = count(*) AS pure FROM m JOIN gold USING (id) GROUP BY ga_id) SELECT count(*) AS n_gas, count(CASE WHEN pure THEN 1 END) AS n_true, count(CASE WHEN NOT pure THEN 1 END) AS n_false FROM z",
    "solution_feasibility": "SELECT * FROM (VALUES ('at most m sources', '3'), ('pinned source', 'd'), ('pinned GA', '7'), ('theta', '2'), ('beta', '3'), ('one attribute a source', '1'), ('spans', 'd')) AS v(rule, detail)",
    "integrated_view": _integrated(),
    "qef_registry": _registry(),
    "own_qef_best_subset": _own_qef(),
    "weight_perturbation": _perturbed(),
    "greedy_subset": _greedy(),
    "char_aggregates": _aggregates(),
    "overall_quality_fixed_sets": f"WITH z AS ({_scores('supplier')}) SELECT cand_id, round(0.5 * card + 0.3 * coverage + 0.2 * redundancy, 5) AS q FROM z",
    "signature_cache": f"WITH {_TUPLES['supplier']}, {_signature(64)} SELECT s AS source_id, bucket, bits FROM sig",
    "pcsa_merge": f"WITH {_TUPLES['supplier']}, {_signature(64)} SELECT s AS source_id, bucket, bits FROM sig",
    "overlap_estimate": _overlap(),
    "pcsa_users": _by_source("user"),
    "pcsa_documents": _by_source("document"),
    "pcsa_hosts": _by_source("host"),
    "approx_distinct_hll": _sketches(),
    "approx_distinct_theta": _sketches(),
    "data_qefs_all_suppliers": _scores_all("supplier"),
    "data_qefs_all_users": _scores_all("user"),
    "data_qefs_all_document_sources": _scores_all("document", "src"),
    "wsum_all_suppliers": _wsum_all(),
    "pcsa_error_all_suppliers": _errors("supplier", {"none": _RAW, "bias": _LESS, "hybrid": _hybrid(4096)}, True),
    "pcsa_error_all_users": _errors("user", {"hybrid": _hybrid(4096)}),
    "pcsa_error_all_documents": _errors("document", {"hybrid": _hybrid(4096)}),
    "pcsa_error_all_hosts": _errors("host", {"hybrid": _hybrid(4096)}),
    "top_cardinality_all_suppliers": _top_all(),
    "tuple_sample": f"WITH {_TUPLES['supplier']} SELECT s AS source_id, count(*) AS n_sampled, count(*) * 10 AS n_estimate FROM t WHERE {_HASH.format(chr(39) + 'sample:' + chr(39) + ' || k')} % 10 = 0 GROUP BY s",
    "zipf_cardinalities": f"WITH {_drawn(700)} SELECT s AS source_id, CAST(drawn AS INTEGER) AS drawn FROM src",
    "general_specialty_draw": f"WITH {_drawn(40)} SELECT i % 2 = 1 AS specialty_source, CAST(sum(CASE WHEN k < half THEN 1 ELSE 0 END) AS BIGINT) AS n_general, CAST(sum(CASE WHEN k >= half THEN 1 ELSE 0 END) AS BIGINT) AS n_specialty FROM t GROUP BY 1",
    "synthetic_sources": _synthetic(),
    "mttf_wsum": _mttf(),
    "remote_sources": "SELECT 'orders' AS source_id, count(DISTINCT o_orderkey) AS cardinality FROM orders UNION ALL SELECT 'parts', count(DISTINCT CAST(p_partkey AS VARCHAR) || '|' || p_brand) FROM part",
    "bucketed_signatures": f"WITH {_TUPLES['supplier']}, {_signature(64)} SELECT s AS source_id, count(*) AS n_buckets, bit_or(bits) AS bits FROM sig GROUP BY s",
    "transform_chain": f"SELECT source_id, n_hat FROM ({_by_source('supplier')}) ORDER BY n_hat DESC, source_id LIMIT 5",
    "solve_sources": f"WITH {_TUPLES['supplier']} SELECT s AS source_id, count(*) AS cardinality FROM t GROUP BY s ORDER BY count(*) DESC, s LIMIT 4",
    "stream_sessions": _SESSIONS,
    "stream_sliding_windows": "SELECT day, count(*) AS n_events FROM (SELECT strftime(date_trunc('day', ts) - INTERVAL 1 DAY * k, '%Y-%m-%d') AS day FROM events, range(0, 2) AS r(k)) GROUP BY day",
    "stream_static_join": "SELECT c_mktsegment, count(*) AS n_events FROM events JOIN customer ON user_id = c_custkey GROUP BY c_mktsegment",
    "stream_distinct_events": "SELECT event_type, count(DISTINCT event_id) AS n_events FROM events GROUP BY event_type",
    "stream_click_to_purchase": "SELECT a.user_id AS user_id, count(*) AS n_pairs FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'click' AND b.event_type = 'purchase' AND b.ts >= a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR GROUP BY a.user_id",
}
