"""DuckDB SQL for the queries of catalog.py, written from the definitions."""

from __future__ import annotations

#: Number of vectors, and the smallest factor from its golden part on that has no divisor in common with it.
N, A = "(SELECT n FROM size)", "(SELECT a FROM size)"
ALPHA, BETA, GAMMA = 1.0, 2.0, 0.5

VEC = """vec AS (SELECT vec_id AS id, embedding::DOUBLE[] AS x FROM embeddings),
size AS (SELECT n, min(a) AS a FROM (SELECT n, unnest(range(greatest(1, floor(0.618::DOUBLE * n)::BIGINT), n + 2)) AS a FROM (SELECT count(*) AS n FROM embeddings)) WHERE gcd(a, n) = 1 GROUP BY n)"""
SIM = "sim AS (SELECT p.id AS i, q.id AS j, round(list_cosine_similarity(p.x, q.x), 6) AS s FROM vec p, vec q)"
EDGE = "ea AS (SELECT DISTINCT least(i, j) AS src, greatest(i, j) AS dst FROM (SELECT i, j, row_number() OVER (PARTITION BY i ORDER BY s DESC, j) AS r FROM sim WHERE i <> j) WHERE r <= 4)"
TRUTH = f"truth AS (SELECT id AS u, (id * {A} + 7) % {N} AS v FROM vec)"


def eb(percent: int = 0) -> str:
    p, q = f"(src * {A} + 7) % {N}", f"(dst * {A} + 7) % {N}"
    return f"eb AS (SELECT least({p}, {q}) AS src, greatest({p}, {q}) AS dst FROM ea WHERE (31 * src + 17 * dst) % 100 >= {percent})"


def top(k: int = 10) -> str:
    return f"""raw AS (SELECT i AS u, (j * {A} + 7) % {N} AS v, s FROM sim),
cand AS (SELECT u * {N} + v AS eid, u, v, round((s + 1) / 2 * 1024) / 1024 AS w FROM (
  SELECT *, row_number() OVER (PARTITION BY u ORDER BY s DESC, v) AS ru, row_number() OVER (PARTITION BY v ORDER BY s DESC, u) AS rv FROM raw) WHERE ru <= {k} OR rv <= {k})"""


SQ = """na AS (SELECT src AS x, dst AS n FROM ea UNION ALL SELECT dst, src FROM ea),
nb AS (SELECT src AS x, dst AS n FROM eb UNION ALL SELECT dst, src FROM eb),
sq AS (SELECT l.eid AS e, m.eid AS f FROM cand l JOIN na ON na.x = l.u JOIN cand m ON m.u = na.n JOIN nb ON nb.x = l.v AND nb.n = m.v WHERE l.eid < m.eid)"""


def base(k: int = 10, percent: int = 0) -> str:
    return ",\n".join((VEC, SIM, EDGE, TRUTH, eb(percent), top(k), SQ))


def other(value: str, key: str) -> str:
    w = f"(PARTITION BY {key} ORDER BY {value} DESC, eid)"
    full = f"(PARTITION BY {key} ORDER BY {value} DESC, eid ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)"
    return f"CASE WHEN row_number() OVER {w} = 1 THEN coalesce(nth_value({value}, 2) OVER {full}, 0.0) ELSE first_value({value}) OVER {full} END"


def iteration(p: int) -> str:
    """CTEs c{p} (candidates after iteration p) and q{p} (squares), from those of p - 1."""
    g, o = GAMMA**p, p - 1
    clamp = lambda s: f"greatest(0.0, least({BETA}, {BETA} + {s}))"
    return f"""f{p} AS (SELECT *, {clamp('s_fe')} AS f_ef, {clamp('s_ef')} AS f_fe FROM q{o}),
m{p} AS (SELECT eid, sum(m) AS m FROM (SELECT e AS eid, f_ef AS m FROM f{p} UNION ALL SELECT f, f_fe FROM f{p}) GROUP BY eid),
d{p} AS (SELECT c{o}.eid, u, v, w, y, z, {ALPHA} * w + coalesce(m, 0.0) AS d FROM c{o} LEFT JOIN m{p} USING (eid)),
r{p} AS (SELECT *, d - {other('z', 'v')} AS yc, d - {other('y', 'u')} AS zc FROM d{p}),
c{p} AS (SELECT eid, u, v, w, d, yc, zc, {g} * yc + {1 - g} * y AS y, {g} * zc + {1 - g} * z AS z FROM r{p}),
q{p} AS (SELECT e, f, {g} * (a.yc + a.zc - a.d - f_ef) + {1 - g} * s_ef AS s_ef, {g} * (b.yc + b.zc - b.d - f_fe) + {1 - g} * s_fe AS s_fe
  FROM f{p} JOIN r{p} a ON a.eid = e JOIN r{p} b ON b.eid = f)"""


ZERO = "c0 AS (SELECT eid, u, v, w, 0.0::DOUBLE AS y, 0.0::DOUBLE AS z FROM cand), q0 AS (SELECT e, f, 0.0::DOUBLE AS s_ef, 0.0::DOUBLE AS s_fe FROM sq)"


def iterations(p: int, start: str | None = None) -> str:
    return ",\n".join([start or base(), ZERO, *map(iteration, range(1, p + 1))])


def matched(source: str, name: str = "m") -> str:
    """The dominant-edge matching of source(side, eid, u, v, w), round by round."""
    return f"""{name}_r(side, eid, u, v, w, pick, dead) AS (
  SELECT side, eid, u, v, w, false, false FROM {source} WHERE w > 0
  UNION ALL
  SELECT side, eid, u, v, w, pick, NOT pick AND (max(pick) OVER (PARTITION BY side, u) OR max(pick) OVER (PARTITION BY side, v)) FROM (
    SELECT side, eid, u, v, w, row_number() OVER (PARTITION BY side, u ORDER BY w DESC, eid) = 1 AND row_number() OVER (PARTITION BY side, v ORDER BY w DESC, eid) = 1 AS pick
    FROM {name}_r WHERE NOT pick AND NOT dead)),
{name} AS (SELECT side, eid, u, v, w FROM {name}_r WHERE pick)"""


def on_weights(k: int = 10, percent: int = 0, where: str = "true") -> str:
    return f"WITH RECURSIVE {base(k, percent)},\nsided AS (SELECT 'w' AS side, eid, u, v, w FROM cand WHERE {where}),\n{matched('sided')}"


def rounds(last: int, start: str | None = None) -> str:
    """Matchings of y and z after each iteration, as m with side 'p y'."""
    parts = " UNION ALL ".join(f"SELECT '{p} {s}' AS side, eid, u, v, {s}c AS w FROM c{p}" for p in range(1, last + 1) for s in "yz")
    return f"WITH RECURSIVE {iterations(last, start)},\nsided AS ({parts}),\n{matched('sided')}"


def history(start: str | None = None) -> str:
    return rounds(3, start) + f""",
ws AS (SELECT m.side, sum(cand.w) AS weight FROM m JOIN cand USING (eid) GROUP BY m.side),
os AS (SELECT a.side, count(*) AS n FROM sq JOIN m a ON a.eid = e JOIN m b ON b.eid = f AND a.side = b.side GROUP BY a.side),
h AS (SELECT split_part(side, ' ', 1)::INT AS p, split_part(side, ' ', 2) AS side, weight, coalesce(n, 0) AS "overlaps", {ALPHA} * weight + {BETA} * coalesce(n, 0) AS objective FROM ws LEFT JOIN os USING (side))
"""


HISTORY = history()
#: The mapping of the best matching of any iteration, the earliest of equals, y before z.
BEST = " SELECT u, v FROM m WHERE side = (SELECT p || ' ' || side FROM h ORDER BY objective DESC, p, side LIMIT 1)"

KEPT = """kept AS (SELECT a.src, a.dst, b.src AS src_b, b.dst AS dst_b FROM ea a JOIN m p ON p.u = a.src JOIN m q ON q.u = a.dst JOIN eb b ON b.src = least(p.v, q.v) AND b.dst = greatest(p.v, q.v))"""


def co(items: str, group: str, item: str, least: int) -> str:
    return f"WITH o AS ({items}) SELECT a.{item} AS src, b.{item} AS dst FROM o a JOIN o b ON a.{group} = b.{group} AND a.{item} < b.{item} GROUP BY 1, 2 HAVING count(*) >= {least}"


SUPP = "g AS (" + co("SELECT DISTINCT l_orderkey, l_suppkey FROM lineitem", "l_orderkey", "l_suppkey", 28) + "), deg AS (SELECT id, count(*) AS degree FROM (SELECT src AS id FROM g UNION ALL SELECT dst FROM g) GROUP BY id)"
WIDTH = "CASE WHEN degree <= 8 THEN 8 WHEN degree <= 16 THEN 16 WHEN degree <= 32 THEN 32 WHEN degree <= 64 THEN 64 WHEN degree <= 128 THEN 128 WHEN degree <= 256 THEN 256 ELSE 512 END"
BINS = f"WITH {SUPP}, bins AS (SELECT id, degree, {WIDTH} AS width, CASE WHEN degree <= 16 THEN 'split' ELSE 'whole' END AS lanes FROM deg)"
SUCC = """SELECT DISTINCT least(u0, user_id) AS src, greatest(u0, user_id) AS dst FROM (
  SELECT user_id, ts, lag(user_id) OVER (ORDER BY ts, event_id) AS u0, lag(ts) OVER (ORDER BY ts, event_id) AS t0 FROM events {0})
WHERE u0 <> user_id AND epoch_us(ts) - epoch_us(t0) <= 20000000"""
HREF = """SELECT page_id, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS href FROM pages"""
LINES = "SELECT doc_id, md5(line) AS line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 20"
G1 = f"WITH {VEC}, {SIM}, {EDGE}"
PART = "g AS (" + co("SELECT DISTINCT l_orderkey, l_partkey FROM lineitem", "l_orderkey", "l_partkey", 2) + ")"


def sinkhorn_sql() -> str:
    out = ["WITH " + base(), "k0 AS (SELECT u, v, exp(-(1 - w) / 0.5) AS p FROM cand)"]
    for i in range(1, 5):
        out.append(f"k{i} AS (SELECT u, v, p / sum(p) OVER (PARTITION BY {'u' if i % 2 else 'v'}) AS p FROM k{i - 1})")
    return ", ".join(out) + " SELECT u, v, round(p, 8) AS p FROM k4"


def propagated(edges: str, name: str, hops: int = 4, classes: int = 12) -> str:
    """CTE name(id, k, x): chances of walks by class of degree in units of their spread, over all of 0 .. n-1."""
    p = f"""{name}n AS (SELECT src AS id, dst AS n FROM {edges} UNION ALL SELECT dst, src FROM {edges}),
{name}d AS (SELECT id, (SELECT count(*) FROM {name}n WHERE {name}n.id = vec.id) AS degree FROM vec),
{name}0 AS (SELECT id, c, greatest(0.0, 1 - abs(log2(degree + 1.0) - c)) AS x FROM {name}d, range({classes}) r(c))"""
    for t in range(1, hops + 1):
        p += f",\n{name}{t} AS (SELECT l.id, c, avg(x) AS x FROM {name}n l JOIN {name}{t - 1} f ON f.id = l.n GROUP BY l.id, c)"
    every = " UNION ALL ".join(f"SELECT id, {t * classes} + c AS k, x FROM {name}{t}" for t in range(hops + 1))
    return p + f""",
{name}a AS (SELECT id, k, coalesce(x, 0.0) AS x FROM (SELECT id FROM vec) CROSS JOIN range({(hops + 1) * classes}) r(k) LEFT JOIN ({every}) USING (id, k)),
{name}s AS (SELECT k, avg(x) AS m, stddev_pop(x) AS s FROM {name}a GROUP BY k),
{name} AS (SELECT id, k, CASE WHEN s > 1e-12 THEN (x - m) / s ELSE 0.0 END AS x FROM {name}a JOIN {name}s USING (k))"""


def end_to_end(percent: int) -> str:
    """Like base(), but with similarities of propagated features of both graphs."""
    lists = lambda f: f"{f}l AS (SELECT id, list(x ORDER BY k) AS x FROM {f} GROUP BY id)"
    raw = "raw AS (SELECT p.id AS u, q.id AS v, round(list_cosine_similarity(p.x, q.x), 6) AS s FROM fal p, fbl q)"
    return ",\n".join((VEC, SIM, EDGE, TRUTH, eb(percent), propagated("ea", "fa"), propagated("eb", "fb"), lists("fa"), lists("fb"), raw, top().split(",\n", 1)[1], SQ))


SQL = {
    "graph_emb_knn": f"{G1} SELECT * FROM ea",
    "permuted_graph": f"{G1}, {eb()} SELECT * FROM eb",
    "noisy_graph": f"{G1} SELECT * FROM ea WHERE (31 * src + 17 * dst) % 100 >= 20",
    "unequal_pair": f"{G1} SELECT * FROM ea WHERE src % 10 <> 0 AND dst % 10 <> 0",
    "graph_part_copurchase": f"WITH {PART} SELECT * FROM g",
    "graph_supp_cosupply": f"WITH {SUPP} SELECT * FROM g",
    "graph_doc_shared_line": f"""WITH l AS (SELECT DISTINCT doc_id, line FROM ({LINES})), s AS (SELECT line, count(*) AS n, min(doc_id) AS f FROM l GROUP BY line HAVING count(*) > 1)
SELECT a.doc_id AS src, b.doc_id AS dst FROM l a JOIN l b USING (line) JOIN s USING (line) WHERE n <= 20 AND a.doc_id < b.doc_id UNION SELECT f, doc_id FROM l JOIN s USING (line) WHERE n > 20 AND f < doc_id""",
    "graph_page_shared_link": co(f"SELECT DISTINCT page_id, href FROM ({HREF})", "href", "page_id", 3),
    "graph_user_succession": SUCC.format(""),
    "temporal_pair": f"SELECT src, dst, sum(x)::BIGINT AS halves FROM (SELECT *, 1 AS x FROM ({SUCC.format("WHERE ts < TIMESTAMP '2024-01-16'")}) UNION ALL SELECT *, 2 FROM ({SUCC.format("WHERE ts >= TIMESTAMP '2024-01-16'")})) GROUP BY src, dst",
    "graph_nation_trade": """WITH p AS (SELECT least(c_nationkey, s_nationkey)::BIGINT AS src, greatest(c_nationkey, s_nationkey)::BIGINT AS dst, count(*) AS c FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey WHERE c_nationkey <> s_nationkey GROUP BY 1, 2)
SELECT src, dst FROM p WHERE c > (SELECT median(c) FROM p)""",
    "embed_degree_profile": f"""WITH {SUPP}, n AS (SELECT src AS x, dst AS n FROM g UNION ALL SELECT dst, src FROM g),
nb AS (SELECT x AS id, round(avg(degree), 6) AS mean_nbr, max(degree) AS max_nbr FROM n JOIN deg ON deg.id = n.n GROUP BY x),
t AS (SELECT a.src AS a, a.dst AS b, c.dst AS c FROM g a JOIN g c ON c.src = a.dst JOIN g e ON e.src = a.src AND e.dst = c.dst),
tri AS (SELECT id, count(*) AS triangles FROM (SELECT a AS id FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY id)
SELECT id, degree, mean_nbr, max_nbr, coalesce(triangles, 0) AS triangles FROM deg JOIN nb USING (id) LEFT JOIN tri USING (id)""",
    "embed_walk_matrix": f"WITH {SUPP}, n AS (SELECT src AS x, dst AS n FROM g UNION ALL SELECT dst, src FROM g), o AS (SELECT x, n AS y, 1.0::DOUBLE / degree AS p FROM n JOIN deg ON deg.id = x) SELECT a.x, b.y, round(sum(a.p * b.p), 9) AS p FROM o a JOIN o b ON a.y = b.x GROUP BY 1, 2",
    "sinkhorn_step": sinkhorn_sql(),
    "gram_matrix": f"WITH {VEC}, e AS (SELECT id, unnest(range(1, len(x) + 1)) AS i, unnest(x) AS x FROM vec) SELECT (a.i - 1)::INT AS i, (b.i - 1)::INT AS j, round(sum(a.x * b.x), 6) AS s FROM e a JOIN e b USING (id) GROUP BY 1, 2",
    "embed_propagated": f"WITH {VEC}, {SIM}, {EDGE}, {propagated('ea', 'fa')} SELECT id, k::INT AS k, round(x, 6) AS x FROM fa",
    "degree_grouping_sets": f"{BINS} SELECT width, lanes, count(*) AS n, max(degree) AS \"most\" FROM bins GROUP BY GROUPING SETS ((width), (lanes), ())",
    "knn_candidates": f"WITH {base()} SELECT * FROM cand",
    "density_candidates": f"WITH {base()} SELECT u, v, round((s + 1) / 2 * 1024) / 1024 AS w FROM (SELECT *, row_number() OVER (PARTITION BY u ORDER BY s DESC, v) AS r FROM raw) WHERE r <= ceil(0.01 * {N})",
    "complete_candidates": "SELECT vec_id AS u, (SELECT count(*) FROM embeddings) AS n FROM embeddings",
    "prior_candidates": f"WITH {VEC}, {TRUTH} SELECT u, v, 0.5::DOUBLE AS w FROM truth WHERE u % 5 = 0",
    "merge_candidates": f"WITH {base()} SELECT u, v, max(w) AS w FROM (SELECT u, v, w FROM cand UNION ALL SELECT u, v, 1.0::DOUBLE FROM truth WHERE u % 5 = 0) GROUP BY u, v",
    "filter_candidates": f"WITH {base()} SELECT * FROM cand WHERE w BETWEEN 0.75 AND 0.95",
    "density_sweep": f"WITH {base()}, dens AS (SELECT unnest([1.0, 2.5, 5.0, 10.0, 25.0])::DOUBLE AS percent), dc AS (SELECT percent, u * {N} + v AS eid, u, v FROM (SELECT *, row_number() OVER (PARTITION BY u ORDER BY s DESC, v) AS r FROM raw), dens WHERE r <= ceil(percent / 100 * {N})), ds AS (SELECT l.percent, count(*) AS squares FROM dc l JOIN na ON na.x = l.u JOIN dc m ON m.u = na.n AND m.percent = l.percent JOIN nb ON nb.x = l.v AND nb.n = m.v WHERE l.eid < m.eid GROUP BY 1) SELECT dc.percent, count(*) AS candidates, max(squares) AS squares, count(truth.u)::DOUBLE / {N} AS recall FROM dc JOIN ds USING (percent) LEFT JOIN truth ON truth.u = dc.u AND truth.v = dc.v GROUP BY dc.percent",
    "overlap_pairs": f"WITH {base()} SELECT * FROM sq",
    "overlap_row_degree": f"WITH {base()} SELECT eid, count(*) AS squares FROM (SELECT e AS eid FROM sq UNION ALL SELECT f FROM sq) GROUP BY eid",
    "top_overlap_edges": f"WITH {base()} SELECT eid, count(*) AS squares FROM (SELECT e AS eid FROM sq UNION ALL SELECT f FROM sq) GROUP BY eid ORDER BY squares DESC, eid LIMIT 20",
    "bp_bound": f"WITH {iterations(1)} SELECT e, f, greatest(0.0, least({BETA}, {BETA} + s_fe)) AS f_ef, greatest(0.0, least({BETA}, {BETA} + s_ef)) AS f_fe FROM q1",
    "bp_strength": f"WITH {iterations(1)} SELECT eid, d FROM c1",
    "bp_strength_unfused": f"WITH {iterations(1)} SELECT eid, d FROM c1",
    "read_volume": f"WITH {base()} SELECT 'fused' AS plan, count(*) AS n_rows FROM sq UNION ALL SELECT 'unfused', 2 * count(*) FROM sq",
    "problem_size": f"WITH {base()}, r AS (SELECT eid, count(*) AS k FROM (SELECT e AS eid FROM sq UNION ALL SELECT f FROM sq) GROUP BY eid) SELECT (SELECT count(*) FROM cand) AS candidates, (SELECT sum(k) FROM r)::BIGINT AS nonzeros, (SELECT max(k) FROM r) AS most",
    "other_max_row": f"WITH {base()} SELECT eid, {other('w', 'u')} AS om FROM cand",
    "other_max_col": f"WITH {base()} SELECT eid, {other('w', 'v')} AS om FROM cand",
    "bp_iter1": f"WITH {iterations(1)} SELECT eid, d, yc AS y, zc AS z FROM c1",
    "bp_pair_update": f"WITH {iterations(1)} SELECT e, f, s_ef, s_fe FROM q1",
    "bp_iter3": f"WITH {iterations(3)} SELECT eid, d, yc AS y, zc AS z FROM c3",
    "bp_history": f"{HISTORY} SELECT * FROM h",
    "running_best": f"{HISTORY} SELECT p, side, objective, max(objective) OVER (PARTITION BY side ORDER BY p) AS best FROM h",
    "score_pivot": f"{HISTORY} SELECT p, max(CASE WHEN side = 'y' THEN objective END) AS y, max(CASE WHEN side = 'z' THEN objective END) AS z FROM h GROUP BY p",
    "round_y_z": f"{rounds(2)} SELECT split_part(side, ' ', 2) AS side, eid FROM m WHERE side LIKE '2 %'",
    "match_dominant": f"{on_weights()} SELECT eid, u, v, w FROM m",
    "match_dominant_rounds": f"WITH RECURSIVE {iterations(1)},\nsided AS (SELECT 'w' AS side, eid, u, v, yc AS w FROM c1),\n{matched('sided')} SELECT eid, u, v, w FROM m",
    "match_phase1": f"WITH {base()} SELECT eid FROM (SELECT eid, row_number() OVER (PARTITION BY u ORDER BY w DESC, eid) AS a, row_number() OVER (PARTITION BY v ORDER BY w DESC, eid) AS b FROM cand) WHERE a = 1 AND b = 1",
    "objective": f"{on_weights()} SELECT weight, n AS \"overlaps\", {ALPHA} * weight + {BETA} * n AS objective FROM (SELECT sum(w) AS weight FROM m), (SELECT count(*) AS n FROM sq WHERE e IN (SELECT eid FROM m) AND f IN (SELECT eid FROM m))",
    "degree_bins": f"{BINS} SELECT * FROM bins",
    "lane_utilisation": f"{BINS} SELECT width, count(*) AS vertices, round(1 - sum(degree) / sum(ceil(degree / width) * width), 6) AS idle FROM bins GROUP BY width",
    "degree_cube": f"{BINS} SELECT width, lanes, count(*) AS n, sum(degree)::BIGINT AS ends FROM bins GROUP BY CUBE (width, lanes)",
    "baseline_nearest": f"WITH {base()} SELECT u, v FROM (SELECT u, v, row_number() OVER (PARTITION BY u ORDER BY s DESC, v) AS r FROM raw) WHERE r = 1",
    "baseline_nearest_matched": f"WITH RECURSIVE {base()},\nsided AS (SELECT 'w' AS side, eid, u, v, s AS w FROM cand JOIN raw USING (u, v)),\n{matched('sided')} SELECT u, v FROM m",
    "align_given": history(base(percent=10)) + BEST,
    "align_given_tables": history(base(percent=10)) + BEST,
    "align_end_to_end": history(end_to_end(10)) + BEST,
    "ncv_gs3": f"""{on_weights(percent=10)}, {KEPT},
k AS (SELECT (SELECT count(*) FROM kept)::DOUBLE AS c, (SELECT count(*) FROM ea WHERE src IN (SELECT u FROM m) AND dst IN (SELECT u FROM m)) AS ia, (SELECT count(*) FROM eb WHERE src IN (SELECT v FROM m) AND dst IN (SELECT v FROM m)) AS ib, (SELECT count(*) FROM m) AS k, (SELECT count(*) FROM ea) AS ea),
r AS (SELECT 2.0::DOUBLE * k / (2 * {N}) AS ncv, c / (ia + ib - c) AS gs3, c / ea AS ec, c / ib AS ics, c / (ea + ib - c) AS s3 FROM k)
SELECT round(ncv, 9) AS ncv, round(gs3, 9) AS gs3, round(ec, 9) AS ec, round(ics, 9) AS ics, round(s3, 9) AS s3, round(sqrt(ncv * gs3), 9) AS ncv_gs3 FROM r""",
    "is_matching": f"{on_weights()} SELECT count(*) = count(DISTINCT u) AND count(*) = count(DISTINCT v) AS valid FROM m",
    "node_accuracy": f"{on_weights(percent=10)} SELECT count(m.u)::DOUBLE / count(*) AS accuracy FROM truth LEFT JOIN m ON m.u = truth.u AND m.v = truth.v",
    "candidate_recall": f"WITH {base(3)} SELECT count(cand.u)::DOUBLE / count(*) AS recall FROM truth LEFT JOIN cand ON cand.u = truth.u AND cand.v = truth.v",
    "neighbourhood_consistency": f"""{on_weights(percent=10)},
x AS (SELECT m.u, i.v AS image FROM m JOIN na ON na.x = m.u JOIN m i ON i.u = na.n), y AS (SELECT m.u, nb.n AS image FROM m JOIN nb ON nb.x = m.v),
z AS (SELECT u, image, (count(*) = 2)::INT AS n_both FROM (SELECT * FROM x UNION ALL SELECT * FROM y) GROUP BY 1, 2)
SELECT u, round(sum(n_both)::DOUBLE / count(*), 9) AS mnc FROM z GROUP BY u""",
    "accuracy_by_label": f"{on_weights()} SELECT label, count(*) AS n, count(m.u) AS \"right\" FROM truth JOIN embeddings ON vec_id = truth.u LEFT JOIN m ON m.u = truth.u AND m.v = truth.v GROUP BY label",
    "accuracy_rollup": f"{on_weights()} SELECT label, part, count(*) AS n, sum(ok)::BIGINT AS \"right\" FROM (SELECT label, vec_id % 3 AS part, (m.u IS NOT NULL)::INT AS ok FROM truth JOIN embeddings ON vec_id = truth.u LEFT JOIN m ON m.u = truth.u AND m.v = truth.v) GROUP BY ROLLUP (label, part)",
    "conserved_edges": f"{on_weights(percent=10)}, {KEPT} SELECT * FROM kept",
    "lost_edges": f"{on_weights(percent=10)}, {KEPT} SELECT src, dst FROM ea EXCEPT ALL SELECT src, dst FROM kept",
    "unmatched_vertices": f"{on_weights(k=1, where='(u, v) NOT IN (SELECT u, v FROM truth WHERE u % 7 = 0)')} SELECT id AS u FROM vec WHERE id NOT IN (SELECT u FROM m)",
    "degree_quantiles": f"WITH {PART}, deg AS (SELECT id, count(*) AS degree FROM (SELECT src AS id FROM g UNION ALL SELECT dst FROM g) GROUP BY id) SELECT quantile_cont(degree, 0.25) AS p25, quantile_cont(degree, 0.5) AS p50, quantile_cont(degree, 0.75) AS p75, quantile_cont(degree, 0.9) AS p90 FROM deg",
    "adjacency_lists": f"WITH {SUPP} SELECT x, string_agg(n::VARCHAR, ',' ORDER BY n) AS neighbours FROM (SELECT src AS x, dst AS n FROM g UNION ALL SELECT dst, src FROM g) GROUP BY x",
    "distinct_neighbours": "SELECT l_suppkey, count(DISTINCT l_partkey) AS parts FROM lineitem GROUP BY 1",
    "rank_variants": f"WITH {base()} SELECT eid, row_number() OVER (PARTITION BY u ORDER BY w DESC, v) AS rn, rank() OVER (PARTITION BY u ORDER BY w DESC) AS rk, dense_rank() OVER (PARTITION BY u ORDER BY w DESC) AS dr, ntile(3) OVER (PARTITION BY u ORDER BY w DESC, v) AS nt FROM cand",
    "cosine_pairs": f"WITH {base()} SELECT u, v, s AS sim FROM cand JOIN raw USING (u, v)",
    "label_centroids": "SELECT label, place::INTEGER AS place, count(*) AS n, round(avg(x), 6) AS mean FROM (SELECT label, unnest(embedding::DOUBLE[]) AS x, unnest(range(len(embedding))) AS place FROM embeddings) GROUP BY label, place",
    "label_profile": f"WITH {VEC}, {SIM}, {EDGE}, c AS (SELECT x, label, count(*) AS c FROM (SELECT src AS x, dst AS n FROM ea UNION ALL SELECT dst, src FROM ea) JOIN embeddings ON vec_id = n GROUP BY x, label) SELECT x, count(*)::INTEGER AS labels, coalesce(string_agg(label || ':' || c, ',' ORDER BY label) FILTER (WHERE c > 1), '') AS often FROM c GROUP BY x",
    "name_weights": f"WITH {SUPP} SELECT src AS u, dst AS v, round(1 - levenshtein(a.s_name, b.s_name)::DOUBLE / greatest(length(a.s_name), length(b.s_name)), 6) AS sim FROM g JOIN supplier a ON a.s_suppkey = src JOIN supplier b ON b.s_suppkey = dst",
    "line_shingles": f"SELECT line, count(DISTINCT doc_id) AS docs FROM ({LINES}) GROUP BY line HAVING count(DISTINCT doc_id) > 1",
    "href_extract": f"SELECT page_id, count(*) AS links, count(DISTINCT href) AS targets FROM ({HREF}) GROUP BY 1",
    "props_json": "SELECT event_type, sum(k)::BIGINT AS total, count(k) AS n FROM (SELECT event_type, (props::JSON->>'k')::INT AS k FROM events) GROUP BY 1",
    "event_interval_pairs": "SELECT a.event_id AS e1, b.event_id AS e2 FROM events a JOIN events b ON a.user_id = b.user_id AND epoch_us(b.ts) - epoch_us(a.ts) BETWEEN 0 AND 1800000000 AND (a.ts < b.ts OR a.event_id < b.event_id)",
    "event_asof": "SELECT event_id, last_view FROM (SELECT event_id, event_type, last_value(CASE WHEN event_type = 'view' THEN event_id END IGNORE NULLS) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS last_view FROM events) WHERE event_type = 'purchase'",
    "turn_graph": "SELECT \"before\", role, count(*) AS n FROM (SELECT role, lag(role) OVER (PARTITION BY conv_id ORDER BY turn, role) AS \"before\" FROM conversations) WHERE \"before\" IS NOT NULL GROUP BY 1, 2",
    "events_tumbling": "SELECT epoch(date_trunc('day', ts))::BIGINT AS start_s, event_type, count(*) AS n, round(sum(value), 3) AS total FROM events GROUP BY 1, 2",
    "events_sliding": "SELECT start_s, count(*) AS n FROM (SELECT epoch(date_trunc('day', ts))::BIGINT - d * 86400 AS start_s FROM events, (VALUES (0), (1)) x(d)) GROUP BY 1",
    "events_session": "SELECT user_id, min(us) AS start_us, max(us) + 3600000000 AS stop_us, count(*) AS n FROM (SELECT user_id, us, sum(fresh) OVER (PARTITION BY user_id ORDER BY us, event_id ROWS UNBOUNDED PRECEDING) AS s FROM (SELECT user_id, event_id, epoch_us(ts) AS us, CASE WHEN epoch_us(ts) - lag(epoch_us(ts)) OVER (PARTITION BY user_id ORDER BY ts, event_id) < 3600000000 THEN 0 ELSE 1 END AS fresh FROM events)) GROUP BY user_id, s",
}
