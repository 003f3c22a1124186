"""DuckDB SQL that recomputes results from the base tables, independently of the engine."""

from __future__ import annotations

from ..functions import coins

M = coins.M


def _merged(pairs: str) -> str:
    return f"SELECT src, dst, count(*) AS w FROM ({pairs}) WHERE src <> dst GROUP BY src, dst"


ARCS = {
    "g1": _merged("SELECT lag(o_custkey) OVER (PARTITION BY l_partkey ORDER BY o_orderdate, o_orderkey) AS src, o_custkey AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "g2": _merged("SELECT a.l_partkey AS src, b.l_partkey AS dst FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) a JOIN (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem) b USING (l_orderkey)"),
    "g3": _merged("SELECT 2 * l_suppkey AS src, 2 * o_custkey + 1 AS dst FROM lineitem JOIN orders ON l_orderkey = o_orderkey"),
    "g4": _merged("SELECT lag(user_id) OVER (ORDER BY ts, event_id) AS src, user_id AS dst FROM events"),
    "g5": """SELECT src, dst, CAST(floor(cos * 1000000 + 0.5) AS BIGINT) AS w FROM (
      SELECT a.vec_id AS src, b.vec_id AS dst, round(list_inner_product(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])) / (sqrt(list_inner_product(CAST(a.embedding AS DOUBLE[]), CAST(a.embedding AS DOUBLE[]))) * sqrt(list_inner_product(CAST(b.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])))), 6) AS cos,
      row_number() OVER (PARTITION BY b.vec_id ORDER BY cos DESC, a.vec_id) AS r FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id) WHERE r <= 10""",
    "g6": _merged("SELECT 2 * page_id AS src, 2 * CAST('0x' || substr(md5(t), 1, 8) AS BIGINT) + 1 AS dst FROM (SELECT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS t FROM pages)"),
    "g7": """WITH l AS (SELECT DISTINCT doc_id, trim(x, ' ') AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS x FROM documents) WHERE length(trim(x, ' ')) >= 20),
      f AS (SELECT line FROM l GROUP BY line HAVING count(*) >= 2)
      SELECT a.doc_id AS src, b.doc_id AS dst, count(*) AS w FROM l a JOIN f USING (line) JOIN l b ON a.line = b.line AND a.doc_id < b.doc_id GROUP BY 1, 2""",
    "g8": _merged("SELECT a.conv_id * 65536 + a.turn AS src, b.conv_id * 65536 + b.turn AS dst FROM conversations a JOIN conversations b ON a.conv_id = b.conv_id AND b.turn = a.turn + 1"),
    "g9": _merged("SELECT CAST(n_nationkey AS BIGINT) AS src, CAST(coalesce(lead(n_nationkey) OVER (PARTITION BY n_regionkey ORDER BY n_nationkey), min(n_nationkey) OVER (PARTITION BY n_regionkey)) AS BIGINT) AS dst FROM nation"),
}


def stats(g: str) -> str:
    return f"""WITH a AS ({ARCS[g]}), d AS (SELECT node, sum(o) AS o, sum(i) AS i FROM (SELECT src AS node, 1 AS o, 0 AS i FROM a UNION ALL SELECT dst, 0, 1 FROM a) GROUP BY node)
    SELECT count(*) AS nodes, CAST(sum(o) AS BIGINT) AS edges, round(sum(o) / count(*), 6) AS avg_deg_ev, round(2 * sum(o) / count(*), 6) AS avg_deg_2ev,
    CAST(max(o) AS BIGINT) AS max_out, CAST(max(i) AS BIGINT) AS max_in, CAST(max(o + i) AS BIGINT) AS max_total FROM d"""


def p31(scheme: str) -> str:
    level = f"({coins.coin_duckdb('0', 'src', 'dst', coins.TAG_LEVEL)} % 3)"
    return {
        "uniform_random": coins.coin_duckdb("0", "src", "dst", coins.TAG_WEIGHT),
        "constant": str(int(0.1 * M)),
        "inverse_indegree": f"{M} // count(*) OVER (PARTITION BY dst)",
        "three_level": f"CASE {level} WHEN 0 THEN {M // 10} WHEN 1 THEN {M // 100} ELSE {M // 1000} END",
        "frequency": f"({M} * w) // sum(w) OVER (PARTITION BY dst)",
    }[scheme]


def weights(g: str, scheme: str) -> str:
    return f"SELECT src, dst, CAST(w AS DOUBLE) AS w, CAST({p31(scheme)} AS BIGINT) AS p31, {coins.edge_key_sql('src', 'dst')} AS ekey FROM ({ARCS[g]})"


def intervals(g: str, scheme: str = "random_mass", mu: float = 1.0) -> str:
    mass = {"full_mass": str(M), "random_mass": coins.coin_duckdb("dst", "0", "0", coins.TAG_MASS), "fixed_mass": str(int(mu * M))}[scheme]
    return f"""SELECT src, dst, CAST((mass * (upto - w)) // total AS BIGINT) AS lo31, CAST((mass * upto) // total AS BIGINT) AS hi31 FROM (
      SELECT src, dst, w, {mass} AS mass, sum(w) OVER (PARTITION BY dst ORDER BY src ROWS UNBOUNDED PRECEDING) AS upto, sum(w) OVER (PARTITION BY dst) AS total FROM ({ARCS[g]}))"""


def _roots(theta: int, tag: int, where: str = "") -> str:
    return f"""nodes AS MATERIALIZED (SELECT node, row_number() OVER (ORDER BY node) - 1 AS idx FROM (SELECT src AS node FROM e UNION SELECT dst FROM e) {where}),
    s AS MATERIALIZED (SELECT sid, {coins.sample_key_sql('sid', tag)} AS skey, node FROM (SELECT sid, {coins.coin_duckdb('sid', '0', '0', coins.TAG_ROOT)} % (SELECT count(*) FROM nodes) AS idx FROM (SELECT unnest(range({theta})) AS sid)) JOIN nodes USING (idx))"""


def rr(g: str, theta: int, model: str = "ic", scheme: str | None = None, where: str = "") -> str:
    """CTEs up to ``rr(sid, node)``, to be followed by a SELECT."""
    if model == "ic":
        return f"""WITH RECURSIVE e AS MATERIALIZED ({weights(g, scheme or 'inverse_indegree')}), {_roots(theta, coins.TAG_IC, where)},
        v AS (SELECT sid, node, skey FROM s UNION SELECT v.sid, e.src, v.skey FROM v JOIN e ON e.dst = v.node WHERE {coins.toss_sql('v.skey', 'e.ekey')} < e.p31),
        rr AS MATERIALIZED (SELECT sid, node FROM v)"""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT *, {coins.edge_key_sql('dst', '0')} AS nkey FROM ({intervals(g, scheme or 'random_mass')})), {_roots(theta, coins.TAG_LT, where)},
    v AS (SELECT sid, node, skey FROM s UNION SELECT v.sid, e.src, v.skey FROM v JOIN e ON e.dst = v.node WHERE {coins.toss_sql('v.skey', 'e.nkey')} >= e.lo31 AND {coins.toss_sql('v.skey', 'e.nkey')} < e.hi31),
    rr AS MATERIALIZED (SELECT sid, node FROM v)"""


def greedy(base: str, k: int) -> str:
    """Unrolled greedy picks over the ``rr`` of ``base``: each pick, then the sets it leaves."""
    parts, last = [], "rr"
    for i in range(1, k + 1):
        parts.append(f"p{i} AS MATERIALIZED (SELECT node, count(*) AS gain FROM {last} GROUP BY node ORDER BY gain DESC, node LIMIT 1)")
        parts.append(f"a{i} AS MATERIALIZED (SELECT * FROM {last} WHERE sid NOT IN (SELECT sid FROM {last} JOIN p{i} USING (node)))")
        last = f"a{i}"
    picks = " UNION ALL ".join(f"SELECT {i} AS rank, node, gain FROM p{i}" for i in range(1, k + 1))
    return f"{base}, {', '.join(parts)}, picks AS ({picks}) SELECT CAST(rank AS INTEGER) AS rank, node, gain, CAST(sum(gain) OVER (ORDER BY rank) AS BIGINT) AS covered FROM picks"


def cascade(g: str, seeds: str, sims: int) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED ({weights(g, 'inverse_indegree')}), s AS (SELECT sim, {coins.sample_key_sql('sim', coins.TAG_IC)} AS skey FROM (SELECT unnest(range({sims})) AS sim)),
    v AS (SELECT sim, node, skey FROM s, (SELECT unnest(CAST([{seeds}] AS BIGINT[])) AS node) UNION SELECT v.sim, e.dst, v.skey FROM v JOIN e ON e.src = v.node WHERE {coins.toss_sql('v.skey', 'e.ekey')} < e.p31)"""


def live_edge(g: str, seeds: str, sims: int) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT *, {coins.edge_key_sql('dst', '0')} AS nkey FROM ({intervals(g)})), s AS (SELECT sim, {coins.sample_key_sql('sim', coins.TAG_LT)} AS skey FROM (SELECT unnest(range({sims})) AS sim)),
    v AS (SELECT sim, node, skey FROM s, (SELECT unnest(CAST([{seeds}] AS BIGINT[])) AS node) UNION SELECT v.sim, e.dst, v.skey FROM v JOIN e ON e.src = v.node WHERE {coins.toss_sql('v.skey', 'e.nkey')} >= e.lo31 AND {coins.toss_sql('v.skey', 'e.nkey')} < e.hi31)"""


def schedule(g: str, k: int, eps: float) -> str:
    """The estimation rounds by the formulas, for the graph's number of nodes."""
    return f"""WITH n AS (SELECT count(*) AS n FROM (SELECT src FROM ({ARCS[g]}) UNION SELECT dst FROM ({ARCS[g]}))),
    c AS (SELECT n, sqrt(2) * {eps} AS e, lgamma(n + 1) - lgamma({k} + 1) - lgamma(n - {k} + 1) AS lc, 1 + ln(2) / ln(n) AS l FROM n),
    m AS (SELECT n, (2 + 2.0 / 3 * e) * (lc + l * ln(n) + ln(log2(n))) * n / (e * e) AS lam, greatest(CAST(floor(log2(n)) AS BIGINT) - 1, 1) AS r FROM c)
    SELECT CAST(i AS INTEGER) AS i, round(n / power(2, i), 6) AS x, CAST(ceil(lam / (n / power(2, i))) AS BIGINT) AS theta FROM (SELECT *, unnest(range(1, r + 1)) AS i FROM m)"""
