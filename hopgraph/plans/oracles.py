"""DuckDB SQL for the registered graph queries: recursive queries, chains of common tables, windows."""

from __future__ import annotations

_FOLLOW = """SELECT src, dst, min(w) AS w FROM (
    SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey) AS dst, l_quantity AS w FROM lineitem)
  WHERE dst IS NOT NULL AND src <> dst GROUP BY src, dst"""
G1 = f"g AS MATERIALIZED ({_FOLLOW})"
G2 = """g AS MATERIALIZED (SELECT DISTINCT src, dst, CAST(1 AS DOUBLE) AS w FROM (
    SELECT o_custkey AS src, lead(o_custkey) OVER (ORDER BY o_orderdate, o_orderkey) AS dst FROM orders WHERE contains(o_orderpriority, 'URGENT'))
  WHERE dst IS NOT NULL AND src <> dst)"""
_BIG = 10**12
G3 = f"""one AS (SELECT DISTINCT o_custkey AS a, o_orderkey + {_BIG} AS b FROM orders UNION SELECT DISTINCT l_orderkey + {_BIG}, l_partkey + {2 * _BIG} FROM lineitem),
g AS MATERIALIZED (SELECT a AS src, b AS dst, CAST(1 AS DOUBLE) AS w FROM one UNION ALL SELECT b, a, 1 FROM one)"""
G4 = f"g AS MATERIALIZED (SELECT l_partkey AS src, l_suppkey + {3 * _BIG} AS dst, sum(l_quantity) AS w FROM lineitem GROUP BY 1, 2)"
G5 = """g AS MATERIALIZED (SELECT DISTINCT src, dst, CAST(1 AS DOUBLE) AS w FROM (
    SELECT user_id AS src, lead(user_id) OVER (ORDER BY ts, event_id) AS dst FROM events) WHERE dst IS NOT NULL AND src <> dst)"""
G6 = f"""g AS MATERIALIZED (SELECT CAST(n_regionkey AS BIGINT) + {5 * _BIG} AS src, CAST(n_nationkey AS BIGINT) + {4 * _BIG} AS dst, CAST(1 AS DOUBLE) AS w FROM nation
  UNION ALL SELECT CAST(c_nationkey AS BIGINT) + {4 * _BIG}, c_custkey, 1 FROM customer
  UNION ALL SELECT CAST(s_nationkey AS BIGINT) + {4 * _BIG}, s_suppkey + {3 * _BIG}, 1 FROM supplier)"""
G7 = """g AS MATERIALIZED (SELECT src, dst, w FROM (SELECT *, row_number() OVER (PARTITION BY src ORDER BY w, dst) AS place FROM (
    SELECT a.vec_id AS src, b.vec_id AS dst, round(1 - list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 12) AS w
    FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id)) WHERE place <= 5)"""
_RANKED = "ranked AS (SELECT row_number() OVER (ORDER BY (v * 7919) % 10007, v) - 1 AS tid, v FROM (SELECT DISTINCT src AS v FROM g))"
_IDS = "ids AS MATERIALIZED (SELECT src AS v FROM g UNION SELECT dst FROM g)"


def _sources(n: int) -> str:
    return f"{_RANKED},\nq AS MATERIALIZED (SELECT tid, v FROM ranked WHERE tid < {n})"


def _hops(graph: str, n: int, k: int, step: str = "JOIN g e ON e.src = r.v", to: str = "e.dst", where: str = "", sources: str | None = None) -> str:
    """Common tables up to h (tid, v, depth), the answer of a k-hop query."""
    return f"""WITH RECURSIVE {graph},
{sources or _sources(n)},
r(tid, v, depth) AS (SELECT tid, v, 0 FROM q UNION SELECT r.tid, {to}, r.depth + 1 FROM r {step} WHERE r.depth < {k} {where}),
h AS MATERIALIZED (SELECT tid, v, min(depth) AS depth FROM r GROUP BY tid, v)"""


def _search(graph: str, n: int, levels: int, sources: str | None = None) -> str:
    """A breadth-first search as a chain, a frontier and what it has seen for each level: r0, r1, ... and h."""
    parts = ["s0 AS MATERIALIZED (SELECT tid, v, 0 AS depth, CAST(NULL AS BIGINT) AS parent FROM q)"]
    for i in range(1, levels + 1):
        parts.append(f"""f{i} AS MATERIALIZED (SELECT s.tid, e.dst AS v, min(s.v) AS parent FROM s{i - 1} s JOIN g e ON e.src = s.v AND s.depth = {i - 1}
  WHERE NOT EXISTS (SELECT 1 FROM s{i - 1} o WHERE o.tid = s.tid AND o.v = e.dst) GROUP BY s.tid, e.dst),
s{i} AS MATERIALIZED (SELECT * FROM s{i - 1} UNION ALL SELECT tid, v, {i}, parent FROM f{i})""")
    return f"WITH {graph},\n{sources or _sources(n)},\n" + ",\n".join(parts) + f",\nh AS (SELECT * FROM s{levels})"


def _shortest(n: int, rounds: int, dmax: int | None = None, graph: str = G1) -> str:
    parts = ["d0 AS MATERIALIZED (SELECT tid, v, CAST(0 AS DOUBLE) AS dist FROM q)"]
    bound = f"WHERE d.dist + e.w <= {dmax}" if dmax is not None else ""
    for i in range(1, rounds + 1):
        parts.append(f"""d{i} AS MATERIALIZED (SELECT tid, v, min(dist) AS dist FROM (SELECT * FROM d{i - 1}
  UNION ALL SELECT d.tid, e.dst, d.dist + e.w FROM d{i - 1} d JOIN g e ON e.src = d.v {bound}) GROUP BY tid, v)""")
    return f"WITH {graph},\n{_sources(n)},\n" + ",\n".join(parts) + f"\nSELECT tid, v, dist FROM d{rounds}"


def _rank(graph: str, start: str, turn: str, end: str = "value", iters: int = 10) -> str:
    parts = [f"x0 AS MATERIALIZED (SELECT v, {start} AS value FROM ids)"]
    for i in range(1, iters + 1):
        parts.append(f"""x{i} AS MATERIALIZED (SELECT ids.v, {turn.format(prev=f'x{i - 1}')} AS value
  FROM ids LEFT JOIN (SELECT e.dst, sum(x.value / o.d) AS s FROM g e JOIN x{i - 1} x ON x.v = e.src JOIN o ON o.v = e.src GROUP BY e.dst) t ON t.dst = ids.v)""")
    return f"""WITH {graph},
{_IDS},
o AS MATERIALIZED (SELECT src AS v, count(*) AS d FROM g GROUP BY src),
{_RANKED},
""" + ",\n".join(parts) + f"\nSELECT v, round({end}, 6) AS rank FROM x{iters}"


_PLAIN_RANK = "CAST(0.15 AS DOUBLE) + 0.85 * coalesce(t.s, 0)"
_LOST = "CAST(0.15 AS DOUBLE) + 0.85 * (coalesce(t.s, 0) + (SELECT coalesce(sum(x.value), 0) FROM {prev} x WHERE x.v NOT IN (SELECT v FROM o)) / (SELECT count(*) FROM ids))"
_FIRST = "(SELECT v FROM ranked WHERE tid = 0)"

_K3 = _hops(G1, 100, 3) + "\nSELECT tid, v, depth FROM h"
_K2 = _hops(G1, 100, 2) + "\nSELECT tid, v, depth FROM h"

_DEGREES = f"""WITH {G1},
deg AS MATERIALIZED (SELECT v, CAST(sum(o) AS BIGINT) AS out_deg, CAST(sum(i) AS BIGINT) AS in_deg FROM (SELECT src AS v, 1 AS o, 0 AS i FROM g UNION ALL SELECT dst, 0, 1 FROM g) GROUP BY v)"""


def _pids(p: int, weight: str = "out_deg", name: str = "cut") -> str:
    """(v, pid, out_deg, in_deg) by ranges of like weight."""
    return f"""{name} AS MATERIALIZED (SELECT v, out_deg, in_deg, CAST(least({p} - 1, CAST(coalesce(sum({weight}) OVER (ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) * {p} // (SELECT CAST(sum({weight}) AS BIGINT) FROM deg)) AS INTEGER) AS pid FROM deg)"""


def _grown() -> str:
    parts = [f"SELECT {p} AS p, count(*) AS cut_edges, count(DISTINCT (a.pid, e.dst)) AS boundary FROM g e JOIN c{p} a ON a.v = e.src JOIN c{p} b ON b.v = e.dst WHERE a.pid <> b.pid" for p in (1, 3, 6, 9)]
    return _DEGREES + ",\n" + ",\n".join(_pids(p, name=f"c{p}") for p in (1, 3, 6, 9)) + "\n" + "\nUNION ALL ".join(parts)


_TILES = f"""{_DEGREES},
{_pids(2)},
{_pids(4, 'in_deg', 'bands')},
tr AS (SELECT v, pid, CAST(least(1, floor(coalesce(sum(out_deg) OVER (PARTITION BY pid ORDER BY v ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) * 2 / greatest(sum(out_deg) OVER (PARTITION BY pid), 1))) AS INTEGER) AS trow FROM cut),
tiles AS MATERIALIZED (SELECT tr.pid, tr.trow, b.pid AS tcol, count(*) AS n_edges FROM g e JOIN tr ON tr.v = e.src JOIN bands b ON b.v = e.dst GROUP BY 1, 2, 3),
least_e AS (SELECT count(*) // 8 AS m FROM g),
spans AS (SELECT pid, trow AS trow_lo, trow AS trow_hi, tcol AS tcol_lo, tcol AS tcol_hi, n_edges FROM tiles)"""


def _merge(source: str, name: str, axis: str) -> str:
    keys, along = ("pid, trow_lo, trow_hi", "tcol_lo") if axis == "h" else ("pid, tcol_lo, tcol_hi", "trow_lo")
    return f"""{name} AS (SELECT pid, min(trow_lo) AS trow_lo, max(trow_hi) AS trow_hi, min(tcol_lo) AS tcol_lo, max(tcol_hi) AS tcol_hi, CAST(sum(n_edges) AS BIGINT) AS n_edges FROM (
    SELECT *, CAST(coalesce(sum(n_edges) OVER (PARTITION BY {keys} ORDER BY {along} ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) // (SELECT m FROM least_e) AS grp FROM {source})
  GROUP BY {keys}, grp)"""


def _local(side: str) -> str:
    mine, other, weight = ("src", "dst", "out_deg") if side == "csr" else ("dst", "src", "in_deg")
    return f"""{_DEGREES},
{_pids(3, weight)},
lo AS (SELECT pid, min(v) AS lo FROM cut GROUP BY pid),
rows AS (SELECT cut.pid, e.{mine} - lo.lo AS local_v, e.{other} - lo.lo AS local_other FROM g e JOIN cut ON cut.v = e.{mine} JOIN lo ON lo.pid = cut.pid)
SELECT pid, local_v, count(*) OVER (PARTITION BY pid ORDER BY local_v RANGE BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS "offset", local_other FROM rows"""


_COST = f"""{_hops(G1, 100, 3)},
deg AS (SELECT src AS v, count(*) AS d FROM g GROUP BY src),
c AS MATERIALIZED (SELECT h.tid, CAST(sum(deg.d) AS BIGINT) AS exec_cost FROM h JOIN deg USING (v) WHERE h.depth < 3 GROUP BY h.tid)"""

_TRI = f"""WITH {G1},
u AS MATERIALIZED (SELECT DISTINCT least(src, dst) AS a, greatest(src, dst) AS b FROM g),
t AS MATERIALIZED (SELECT x.a, x.b, y.b AS c FROM u x JOIN u y ON y.a = x.b JOIN u z ON z.a = x.a AND z.b = y.b)"""
_LOCAL_TRI = "SELECT v, count(*) AS n FROM (SELECT a AS v FROM t UNION ALL SELECT b FROM t UNION ALL SELECT c FROM t) GROUP BY v"

_ALL_PAIRS = _search(G2, 0, 20, f"{_IDS},\nq AS (SELECT v AS tid, v FROM ids)") + ",\np AS MATERIALIZED (SELECT depth, count(*) AS n_pairs FROM h GROUP BY depth)"
_PAIRS = f"{_sources(100)},\npairs AS (SELECT a.tid, a.v AS src, b.v AS dst FROM ranked a JOIN ranked b ON b.tid = a.tid + 1 WHERE a.tid < 100)"
_REACH = _search(G2, 100, 20, _PAIRS) + "\nSELECT p.src, p.dst, h.depth AS hops FROM pairs p LEFT JOIN h ON h.tid = p.tid AND h.v = p.dst"


def _through() -> str:
    parts = ["m0 AS MATERIALIZED (SELECT tid, v, CAST(v % 50 = 0 AS INTEGER) AS mask, 0 AS depth FROM q)"]
    for i in range(1, 5):
        parts.append(f"""m{i} AS MATERIALIZED (SELECT tid, v, mask, min(depth) AS depth FROM (SELECT * FROM m{i - 1} UNION ALL
  SELECT m.tid, e.dst, greatest(m.mask, CAST(e.dst % 50 = 0 AS INTEGER)), {i} FROM m{i - 1} m JOIN g e ON e.src = m.v WHERE m.depth = {i - 1}) GROUP BY tid, v, mask)""")
    return f"WITH {G1},\n{_sources(100)},\n" + ",\n".join(parts) + "\nSELECT tid, v, min(depth) AS depth FROM m4 WHERE mask = 1 GROUP BY tid, v"


def _through_edge() -> str:
    parts = ["m0 AS MATERIALIZED (SELECT tid, v, 0 AS mask, 0 AS depth FROM q)"]
    for i in range(1, 4):
        parts.append(f"""m{i} AS MATERIALIZED (SELECT tid, v, mask, min(depth) AS depth FROM (SELECT * FROM m{i - 1} UNION ALL
  SELECT m.tid, e.dst, greatest(m.mask, CAST(e.w = 50 AS INTEGER)), {i} FROM m{i - 1} m JOIN g e ON e.src = m.v WHERE m.depth = {i - 1}) GROUP BY tid, v, mask)""")
    return f"WITH {G1},\n{_sources(100)},\n" + ",\n".join(parts) + "\nSELECT tid, v, min(depth) AS depth FROM m3 WHERE mask = 1 GROUP BY tid, v"


def _paths() -> str:
    parts = ["p0 AS MATERIALIZED (SELECT tid, v, CAST(v AS VARCHAR) AS path FROM q)"]
    for i in range(1, 4):
        parts.append(f"p{i} AS MATERIALIZED (SELECT s.tid, s.v, p.path || '>' || s.v AS path FROM s3 s JOIN p{i - 1} p ON p.tid = s.tid AND p.v = s.parent WHERE s.depth = {i})")
    return _search(G1, 100, 3) + ",\n" + ",\n".join(parts) + "\n" + "\nUNION ALL ".join(f"SELECT tid, v, path FROM p{i}" for i in range(4))


def _components() -> str:
    parts = ["x0 AS MATERIALIZED (SELECT v, v AS c FROM ids)", "b AS MATERIALIZED (SELECT src, dst FROM g UNION SELECT dst, src FROM g)"]
    for i in range(1, 7):
        parts.append(f"x{i} AS MATERIALIZED (SELECT x.v, least(x.c, coalesce(t.m, x.c)) AS c FROM x{i - 1} x LEFT JOIN (SELECT b.dst, min(y.c) AS m FROM b JOIN x{i - 1} y ON y.v = b.src GROUP BY b.dst) t ON t.dst = x.v)")
    return f"WITH {G6},\n{_IDS},\n" + ",\n".join(parts) + "\nSELECT v, c AS component FROM x6"


def _profiles() -> str:
    parts = []
    for name, graph in (("part_next", G1), ("cust_next", G2), ("cust_order_part", G3), ("part_supp", G4), ("user_next", G5), ("geo", G6)):
        parts.append(f"SELECT * FROM (WITH {graph}, {_IDS} SELECT '{name}' AS graph, (SELECT count(*) FROM ids) AS n_vertices, (SELECT count(*) FROM g) AS n_edges, round((SELECT count(*) FROM g) / (SELECT count(*) FROM ids), 6) AS avg_out_degree)")
    return "\nUNION ALL ".join(parts)


ORACLES: dict[str, str] = {
    **dict.fromkeys(("khop_k3", "khop_auto_k3", "khop_bits_k3", "khop_batch_shared_k3", "khop_async_k3", "khop_sync_k3", "khop_tiles_k3"), _K3),
    "khop_k1": _hops(G1, 100, 1) + "\nSELECT tid, v, depth FROM h",
    "khop_k2": _K2,
    "khop_pull_k2": _K2,
    "khop_without_sources_k2": _hops(G1, 100, 2) + "\nSELECT tid, v, depth FROM h WHERE depth > 0",
    "khop_fifo_k2": _hops(G1, 10, 2) + "\nSELECT tid, v, depth FROM h",
    "khop_dedupe_k2": _hops(G1, 100, 2) + "\nSELECT tid, v, depth FROM h UNION ALL SELECT tid + 100, v, depth FROM h",
    "khop_window_sym_k3": _hops(G3, 20, 3) + "\nSELECT tid, v, depth FROM h",
    "khop_in_direction_k2": _hops(G1, 100, 2, "JOIN g e ON e.dst = r.v", "e.src") + "\nSELECT tid, v, depth FROM h",
    "khop_filtered_k3": _hops(G1, 100, 3, where="AND e.w >= 25") + "\nSELECT tid, v, depth FROM h",
    "khop_vertex_filtered_k2": _hops(G1, 100, 2, "JOIN g e ON e.src = r.v JOIN part p ON p.p_partkey = e.dst", where="AND p.p_size >= 10") + "\nSELECT tid, v, depth FROM h",
    "khop_union_sources": _hops(G1, 100, 2, sources=f"{_RANKED},\nq AS (SELECT tid // 10 AS tid, v FROM ranked WHERE tid < 100)") + "\nSELECT tid AS qid, v, depth FROM h",
    "merged_sources_k2": _hops(G1, 100, 2) + "\nSELECT v, min(depth) AS depth FROM h GROUP BY v",
    "khop3_level_sizes": _hops(G1, 100, 3) + "\nSELECT tid, depth, count(*) AS n FROM h GROUP BY tid, depth",
    "khop3_1000_traversals": _hops(G1, 1000, 3) + "\nSELECT qid, round(avg(n), 6) AS avg_reached FROM (SELECT tid // 10 AS qid, tid, count(*) AS n FROM h GROUP BY tid) GROUP BY qid",
    "khop3_q350_counts": _hops(G1, 350, 3) + "\nSELECT tid, count(*) AS n FROM h GROUP BY tid",
    "bfs_depth": _search(G2, 100, 20) + "\nSELECT tid, v, depth FROM h",
    "bfs_parent": _search(G2, 100, 20) + "\nSELECT tid, v, parent FROM h WHERE depth > 0",
    "bfs256_bits_counts": _search(G2, 256, 20) + "\nSELECT tid, count(*) AS n FROM h GROUP BY tid",
    "reachable_pairs": _REACH,
    "reachable_pairs_two_sided": _REACH,
    "paths_k3": _paths(),
    "must_visit": _through(),
    "must_edge": _through_edge(),
    "sssp": _shortest(100, 20),
    "sssp_k4": _shortest(100, 4),
    "sssp_knn": _shortest(20, 40, graph=G7).replace("SELECT tid, v, dist FROM d40", "SELECT tid, v, round(dist, 6) AS dist FROM d40"),
    "distance_bound": _shortest(100, 12, 12),
    "pagerank10": _rank(G1, "CAST(1 AS DOUBLE)", _PLAIN_RANK),
    "pagerank_pull10": _rank(G1, "CAST(1 AS DOUBLE)", _PLAIN_RANK),
    "pagerank_normalized": _rank(G1, "CAST(1 AS DOUBLE)", _PLAIN_RANK, "value / (SELECT count(*) FROM ids)"),
    "pagerank_dangling": _rank(G4, "CAST(1 AS DOUBLE)", _PLAIN_RANK),
    "pagerank_redistributed": _rank(G4, "CAST(1 AS DOUBLE)", _LOST),
    "personalized_rank": _rank(G1, f"CASE WHEN v = {_FIRST} THEN CAST(1 AS DOUBLE) ELSE 0 END", f"CASE WHEN ids.v = {_FIRST} THEN CAST(0.15 AS DOUBLE) ELSE 0 END + 0.85 * coalesce(t.s, 0)"),
    "components": _components(),
    "components_by_labels": _components(),
    "triangles": f"{_TRI}\nSELECT count(*) AS n FROM t",
    "local_triangles": f"{_TRI}\n{_LOCAL_TRI}",
    "clustering": f"""{_TRI},
n AS ({_LOCAL_TRI}),
d AS (SELECT v, count(*) AS d FROM (SELECT a AS v FROM u UNION ALL SELECT b FROM u) GROUP BY v)
SELECT d.v, round(CASE WHEN d.d > 1 THEN 2 * coalesce(n.n, 0) / (d.d * (d.d - 1)) ELSE 0 END, 6) AS coefficient FROM d LEFT JOIN n USING (v)""",
    "hop_plot": _ALL_PAIRS + "\nSELECT depth, n_pairs, round(sum(n_pairs) OVER (ORDER BY depth) / sum(n_pairs) OVER (), 6) AS cum_share FROM p",
    "effective_diameter": _ALL_PAIRS + """,
x AS (SELECT depth, CAST(sum(n_pairs) OVER (ORDER BY depth) AS DOUBLE) AS c, CAST(sum(n_pairs) OVER () AS DOUBLE) AS t FROM p),
y AS (SELECT *, coalesce(lag(c) OVER (ORDER BY depth), 0) AS b FROM x)
SELECT max(depth) AS diameter,
  round(arg_min(depth - 1 + (0.5 * t - b) / (c - b), depth) FILTER (c >= 0.5 * t), 6) AS eff50,
  round(arg_min(depth - 1 + (0.9 * t - b) / (c - b), depth) FILTER (c >= 0.9 * t), 6) AS eff90 FROM y""",
    "influence": _hops(G1, 100, 3) + "\nSELECT tid, round(sum(pow(0.5, depth)), 6) AS score FROM h GROUP BY tid",
    "neighborhood_agg": _hops(G1, 100, 2) + "\nSELECT tid, p_brand AS brand, count(*) AS n, CAST(sum(CAST(round(p_retailprice * 100) AS BIGINT)) AS BIGINT) AS price_cents FROM h JOIN part ON p_partkey = h.v GROUP BY tid, p_brand",
    "root_degree": f"WITH {G1},\n{_sources(100)},\nd AS (SELECT src, count(*) AS d FROM g GROUP BY src)\nSELECT round(avg(coalesce(d.d, 0)), 6) AS avg_degree FROM q LEFT JOIN d ON d.src = q.v",
    "sharing_factor": _hops(G1, 100, 3) + """,
deg AS (SELECT src AS v, count(*) AS d FROM g GROUP BY src),
m AS (SELECT depth, v, count(*) AS m FROM h WHERE depth < 3 GROUP BY depth, v)
SELECT depth AS level, CAST(sum(m) AS BIGINT) AS frontier_rows, count(*) AS distinct_vertices, CAST(sum(m * coalesce(d, 0)) AS BIGINT) AS edges_per_query, CAST(sum(coalesce(d, 0)) AS BIGINT) AS edges_shared FROM m LEFT JOIN deg USING (v) GROUP BY depth""",
    "memory_model": f"WITH {G1},\n{_IDS},\nn AS (SELECT count(*) AS n FROM ids), q AS (SELECT CAST(unnest([10, 100, 350]) AS BIGINT) AS q)\nSELECT q, 'full' AS state, q * n * 8 AS bytes FROM q, n UNION ALL SELECT q, 'window', q * n * 8 FROM q, n UNION ALL SELECT q, 'bits', (3 * q * n + 7) // 8 FROM q, n",
    "dataset_profile": _profiles(),
    "degree_profile": f"{_DEGREES}\nSELECT v, out_deg, in_deg FROM deg",
    "reindex": f"WITH {G3},\n{_IDS}\nSELECT v AS ext_id, row_number() OVER (ORDER BY v) - 1 AS id FROM ids",
    "normalize_symmetric": f"WITH {G1}\nSELECT src, dst, min(w) AS w FROM (SELECT src, dst, w FROM g UNION ALL SELECT dst, src, w FROM g) GROUP BY src, dst",
    "range_cut": f"{_DEGREES},\n{_pids(6)}\nSELECT pid, min(v) AS lo, max(v) AS hi, CAST(sum(out_deg) AS BIGINT) AS n_out FROM cut GROUP BY pid",
    "range_cut_by_vertices": f"{_DEGREES},\n{_pids(6, '1')}\nSELECT pid, CAST(sum(out_deg) AS BIGINT) AS n_edges FROM cut GROUP BY pid",
    "hash_cut_balance": f"WITH {G1}\nSELECT CAST(src % 6 AS INTEGER) AS pid, count(*) AS n_edges FROM g GROUP BY 1",
    "boundary_growth": _grown(),
    "edge_tiles": f"{_TILES}\nSELECT pid, trow, tcol, n_edges FROM tiles",
    "tile_consolidation_h": f"{_TILES},\n{_merge('spans', 'x', 'h')}\nSELECT pid, trow_lo AS trow, tcol_lo, tcol_hi, n_edges FROM x",
    "tile_consolidation_v": f"{_TILES},\n{_merge('spans', 'x', 'v')}\nSELECT pid, trow_lo, trow_hi, tcol_lo AS tcol, n_edges FROM x",
    "tile_consolidation_hv": f"{_TILES},\n{_merge('spans', 'x', 'h')},\n{_merge('x', 'y', 'v')}\nSELECT pid, trow_lo, trow_hi, tcol_lo, tcol_hi, n_edges FROM y",
    "csr_rows": _local("csr"),
    "csc_rows": _local("csc"),
    **dict.fromkeys(("packed_round_trip", "packed_csc_round_trip"), f"WITH {G1}\nSELECT src, dst, w FROM g"),
    **dict.fromkeys(("graphdb_baseline_answers", "serialized_answers", "batch_answers"), _hops(G1, 100, 3) + "\nSELECT tid, count(*) AS n FROM h GROUP BY tid"),
    "khop3_sweep": _hops(G1, 350, 3) + ",\nc AS (SELECT tid, count(*) AS n FROM h GROUP BY tid)\nSELECT q, CAST(sum(n) AS BIGINT) AS n_answers FROM c JOIN (SELECT unnest([10, 25, 50, 100, 150, 200, 250, 300, 350]) AS q) ON tid < q GROUP BY q",
    "bfs_sweep": _search(G2, 256, 20) + ",\nc AS (SELECT tid, count(*) AS n FROM h GROUP BY tid)\nSELECT q, CAST(sum(n) AS BIGINT) AS n_answers FROM c JOIN (SELECT unnest([1, 64, 128, 256]) AS q) ON tid < q GROUP BY q",
    "pagerank_by_p": f"SELECT p, v, rank FROM (SELECT unnest([1, 3, 6, 9]) AS p), ({_rank(G1, 'CAST(1 AS DOUBLE)', _PLAIN_RANK)})",
    "pagerank_lookup3": _rank(G1, "CAST(1 AS DOUBLE)", _PLAIN_RANK, iters=3),
    "placed_edges": f"{_DEGREES},\n{_pids(3)}\nSELECT 'out' AS side, pid, src, dst FROM g JOIN cut ON cut.v = src UNION ALL SELECT 'in', pid, src, dst FROM g JOIN cut ON cut.v = dst",
    "boundary_values": f"""{_DEGREES},
{_pids(3)}
SELECT a.pid, e.dst AS v, max(b.out_deg) AS value FROM g e JOIN cut a ON a.v = e.src JOIN cut b ON b.v = e.dst WHERE a.pid <> b.pid AND b.out_deg > 0 GROUP BY 1, 2""",
    "boundary_messages": f"{_DEGREES},\n{_pids(3)}\nSELECT pid, dst AS v, min(src) AS value FROM g JOIN cut ON cut.v = dst GROUP BY 1, 2",
    "tile_statistics": f"{_TILES}\nSELECT count(*) AS tiles, 16 - count(*) AS empty, CAST(count(*) FILTER (n_edges < 4) AS BIGINT) AS tiny, round(avg(n_edges), 6) AS mean_edges, max(n_edges) AS most_edges FROM tiles",
    "range_imbalance": f"{_DEGREES},\n{_pids(6)},\nr AS (SELECT pid, CAST(sum(out_deg) AS BIGINT) AS n FROM cut GROUP BY pid)\nSELECT max(n) AS most, round(avg(n), 6) AS mean, round(max(n) / avg(n), 6) AS imbalance FROM r",
    "edge_degrees_by_tile": f"WITH {G1}\nSELECT src AS v, count(*) AS n FROM g GROUP BY src",
    "greatest_in_two_hops": f"""WITH {G1},
{_IDS},
a AS MATERIALIZED (SELECT ids.v, greatest(ids.v, coalesce(max(e.src), ids.v)) AS value FROM ids LEFT JOIN g e ON e.dst = ids.v GROUP BY ids.v)
SELECT a.v, greatest(a.value, coalesce(max(b.value), a.value)) AS value FROM a LEFT JOIN g e ON e.dst = a.v LEFT JOIN a b ON b.v = e.src GROUP BY a.v, a.value""",
    "mean_response": f"{_COST}\nSELECT tid // 10 AS qid, round(avg(exec_cost), 6) AS response_ms FROM c GROUP BY 1",
    "queue_speedup": f"{_COST}\nSELECT tid, round(CAST(sum(exec_cost) OVER (ORDER BY tid ROWS UNBOUNDED PRECEDING) AS DOUBLE) / exec_cost, 6) AS ratio FROM c",
    "cost_scaling": f"{_COST},\nt AS (SELECT q, CAST(sum(exec_cost) AS DOUBLE) AS ms FROM c JOIN (SELECT unnest([10, 25, 50, 100]) AS q) ON tid < q GROUP BY q)\nSELECT q, round(first_value(ms) OVER (ORDER BY q) / ms, 6) AS speed FROM t",
    "cost_exponent": f"""{_COST},
t AS (SELECT q, CAST(sum(exec_cost) AS DOUBLE) AS ms FROM c JOIN (SELECT unnest([10, 25, 50, 100]) AS q) ON tid < q GROUP BY q),
s AS (SELECT q, ms / first_value(ms) OVER (ORDER BY q) AS ratio, q / first_value(q) OVER (ORDER BY q) AS times FROM t)
SELECT q, round(ratio, 6) AS ratio, CASE WHEN times > 1 THEN round(ln(ratio) / ln(times), 6) END AS exponent FROM s""",
    "serialized_wait_model": f"{_COST}\nSELECT tid, exec_cost, CAST(coalesce(sum(exec_cost) OVER (ORDER BY tid ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS wait_cost, CAST(sum(exec_cost) OVER (ORDER BY tid ROWS UNBOUNDED PRECEDING) AS BIGINT) AS response_cost FROM c",
    "response_cdf": f"{_COST}\nSELECT DISTINCT exec_cost, round(cume_dist() OVER (ORDER BY exec_cost), 6) AS share FROM c",
    "response_curve": f"{_COST}\nSELECT row_number() OVER (ORDER BY exec_cost, tid) AS place, exec_cost FROM c",
    "response_histogram": f"{_COST}\nSELECT exec_cost // 1000 AS bucket, count(*) AS n FROM c GROUP BY 1",
    "response_summary": f"{_COST}\nSELECT count(*) AS n, round(avg(exec_cost), 4) AS mean, round(stddev(exec_cost), 4) AS stddev, round(quantile_cont(exec_cost, 0.4), 4) AS p40, round(quantile_cont(exec_cost, 0.5), 4) AS p50, round(quantile_cont(exec_cost, 0.8), 4) AS p80, round(quantile_cont(exec_cost, 0.9), 4) AS p90, round(quantile_cont(exec_cost, 0.75) - quantile_cont(exec_cost, 0.25), 4) AS iqr, max(exec_cost) AS max FROM c",
    "threshold_share": f"{_COST},\nl AS (SELECT CAST(unnest([5000, 10000, 15000, 20000]) AS BIGINT) AS threshold)\nSELECT threshold, round(avg(CASE WHEN exec_cost <= threshold THEN 1.0 ELSE 0.0 END), 6) AS share FROM c, l GROUP BY threshold",
    "visited_distinct_by_p": _hops(G1, 100, 3) + "\nSELECT p, (SELECT count(DISTINCT v) FROM h) AS n_distinct FROM (SELECT unnest([1, 3, 6, 9]) AS p)",
    "page_links": """WITH p AS (SELECT regexp_extract(url, '://([^/?#]*)', 1) AS host, unnest(regexp_extract_all(html, 'href="(/[^"]*)"', 1)) AS path FROM pages)
SELECT DISTINCT host AS src, host || path AS dst FROM p""",
    "dataset_knn": """WITH d AS (SELECT a.vec_id AS src, b.vec_id AS dst, round(1 - list_cosine_similarity(CAST(a.embedding AS DOUBLE[]), CAST(b.embedding AS DOUBLE[])), 12) AS w FROM embeddings a JOIN embeddings b ON a.vec_id <> b.vec_id),
r AS (SELECT src, dst, CAST(row_number() OVER (PARTITION BY src ORDER BY w, dst) AS INTEGER) AS place FROM d)
SELECT src, dst, place FROM r WHERE place <= 5""",
}
