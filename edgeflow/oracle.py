"""DuckDB SQL for the same results: edge lists, keyed recursion, and chains of unrolled supersteps."""

from __future__ import annotations

K = 16


def _e(src: str, dst: str, rest: str, weight: str = "CAST(1 AS DOUBLE)") -> str:
    return f"SELECT CAST({src} AS BIGINT) AS src, CAST({dst} AS BIGINT) AS dst, CAST({weight} AS DOUBLE) AS weight {rest}"


def _chain(table: str, key: str, by: str, order: str, kind: int) -> str:
    return f"SELECT src, dst, CAST(1 AS DOUBLE) AS weight FROM (SELECT CAST({key} AS BIGINT)*16+{kind} AS src, CAST(lead({key}) OVER (PARTITION BY {by} ORDER BY {order}) AS BIGINT)*16+{kind} AS dst FROM {table}) WHERE dst IS NOT NULL"


EDGES = {
    "order_part": _e("l_orderkey*16+5", "l_partkey*16+4", "FROM lineitem"),
    "part_supplier": _e("p*16+4", "s*16+3", "FROM (SELECT DISTINCT l_partkey AS p, l_suppkey AS s FROM lineitem)"),
    "part_supplier_quantity": _e("l_partkey*16+4", "l_suppkey*16+3", "FROM lineitem GROUP BY l_partkey, l_suppkey", "min(l_quantity)"),
    "customer_order": _e("o_custkey*16+2", "o_orderkey*16+5", "FROM orders"),
    "user_events": _chain("events", "event_id", "user_id", "ts, event_id", 6),
    "user_type_events": _chain("events", "event_id", "user_id, event_type", "ts, event_id", 6),
    "turns": _chain("(SELECT conv_id*1024+turn AS t, * FROM conversations)", "t", "conv_id", "turn", 11),
    "geography": " UNION ALL ".join((_e("n_regionkey*16+0", "n_nationkey*16+1", "FROM nation"), _e("c_nationkey*16+1", "c_custkey*16+2", "FROM customer"), _e("s_nationkey*16+1", "s_suppkey*16+3", "FROM supplier"))),
    "co_purchase": _e("p*16+4", "q*16+4", "FROM (SELECT DISTINCT a.l_partkey AS p, b.l_partkey AS q FROM lineitem a JOIN lineitem b ON a.l_orderkey = b.l_orderkey WHERE a.l_partkey < b.l_partkey AND a.l_returnflag = 'R' AND b.l_returnflag = 'R' AND a.l_quantity >= 40 AND b.l_quantity >= 40)"),
    "shared_lines": _e("f*16+8", "d*16+8", "FROM (WITH l AS (SELECT DISTINCT doc_id, line FROM (SELECT doc_id, unnest(string_split(text, chr(10))) AS line FROM documents) WHERE length(line) >= 40), m AS (SELECT line, min(doc_id) AS f FROM l GROUP BY line) SELECT DISTINCT f, l.doc_id AS d FROM l JOIN m USING (line) WHERE l.doc_id > f)"),
    "links": _e("page_id*16+10", "(dense_rank() OVER (ORDER BY href) - 1)*16+13", "FROM (SELECT DISTINCT page_id, unnest(regexp_extract_all(html, 'href=\"([^\"]*)\"', 1)) AS href FROM pages)"),
    "hosts": _e("page_id*16+10", "(dense_rank() OVER (ORDER BY host) - 1)*16+12", "FROM (SELECT page_id, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages) WHERE host <> ''"),
}
EDGES["thin"] = EDGES["customer_order"] + " UNION ALL " + _e("l_orderkey*16+5", "l_partkey*16+4", "FROM lineitem WHERE l_quantity = 50")


def sym(edges: str) -> str:
    return f"WITH one AS ({edges}) SELECT src, dst, weight FROM one UNION ALL SELECT dst AS src, src AS dst, weight FROM one"


def scramble(x: str, seed: int) -> str:
    p = 2147483647
    h = f"((({x}) % {p}) * 48271 + CAST({seed} AS BIGINT) * 1013904223) % {p}"
    h = f"(xor({h}, ({h}) >> 13) * 69621 + 12345) % {p}"
    return f"(xor({h}, ({h}) >> 11) * 39373 + {seed}) % {p}"


def scrambled(x: str, seeds: dict[str, int], source: str) -> str:
    """Columns of hashes in three nested steps, each written once."""
    p = 2147483647
    one = f"SELECT *, " + ", ".join(f"((({x}) % {p}) * 48271 + CAST({s} AS BIGINT) * 1013904223) % {p} AS h_{n}" for n, s in seeds.items()) + f" FROM {source}"
    two = "SELECT * REPLACE (" + ", ".join(f"(xor(h_{n}, h_{n} >> 13) * 69621 + 12345) % {p} AS h_{n}" for n in seeds) + f") FROM ({one})"
    return "SELECT * REPLACE (" + ", ".join(f"(xor(h_{n}, h_{n} >> 11) * 39373 + {s}) % {p} AS h_{n}" for n, s in seeds.items()) + f") FROM ({two})"


#: The row numbers of synthetic graphs that are made over a given table.
ROWS = "(SELECT o_orderkey AS id FROM orders)"


def uniform_over(n: int, rows: str = ROWS) -> str:
    return f"SELECT CAST(h_a % {n} AS BIGINT)*16 AS src, CAST(h_b % {n} AS BIGINT)*16 AS dst, CAST(1 AS DOUBLE) AS weight FROM ({scrambled('id', {'a': 1, 'b': 2}, rows)})"


def uniform(n: int, m: int) -> str:
    return uniform_over(n, f"(SELECT range AS id FROM range({m}))")


def scale_free(scale: int, factor: int = 16) -> str:
    return scale_free_over(scale, f"(SELECT range AS id FROM range({factor << scale}))")


def scale_free_over(scale: int, rows: str = ROWS) -> str:
    made = scrambled("id", {f"l{i}": i + 11 for i in range(scale)}, rows)
    src = " + ".join(f"(CASE WHEN h_l{i} % 100 >= 76 THEN {1 << (scale - 1 - i)} ELSE 0 END)" for i in range(scale))
    dst = " + ".join(f"(CASE WHEN (h_l{i} % 100 >= 57 AND h_l{i} % 100 < 76) OR h_l{i} % 100 >= 95 THEN {1 << (scale - 1 - i)} ELSE 0 END)" for i in range(scale))
    return f"SELECT CAST({src} AS BIGINT)*16 AS src, CAST({dst} AS BIGINT)*16 AS dst, CAST(1 AS DOUBLE) AS weight FROM ({made})"


def grid(k: int) -> str:
    return _e("i*16", "(i+1)*16", f"FROM (SELECT range AS i FROM range({k * k})) WHERE i % {k} < {k - 1}") + " UNION ALL " + _e("i*16", f"(i+{k})*16", f"FROM (SELECT range AS i FROM range({k * (k - 1)}))")


def path_over(rows: str = ROWS) -> str:
    return _e("a.id*16", "b.id*16", f"FROM {rows} a JOIN {rows} b ON b.id = a.id + 1")


def grid_over(k: int, rows: str = ROWS) -> str:
    return f"{path_over(rows)} WHERE a.id % {k} < {k - 1} UNION ALL " + _e("a.id*16", "b.id*16", f"FROM {rows} a JOIN {rows} b ON b.id = a.id + {k}")


def path(n: int) -> str:
    return _e("i*16", "(i+1)*16", f"FROM (SELECT range AS i FROM range({n - 1}))")


def wcc(edges: str) -> str:
    """Keyed recursion: each vertex holds one row, overwritten by smaller labels."""
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({sym(edges)})),
    cc(vid, component) USING KEY (vid) AS (
      SELECT DISTINCT src, src FROM e
      UNION
      SELECT e.dst, min(cc.component) FROM cc JOIN e ON e.src = cc.vid JOIN recurring.cc AS r ON r.vid = e.dst WHERE cc.component < r.component GROUP BY e.dst)
    SELECT vid, component FROM cc"""


def sssp(edges: str, source: int) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT src, dst, min(weight) AS w FROM ({sym(edges)}) GROUP BY src, dst),
    d(vid, dist) USING KEY (vid) AS (
      SELECT CAST({source} AS BIGINT), CAST(0 AS DOUBLE)
      UNION
      SELECT e.dst, min(d.dist + e.w) FROM d JOIN e ON e.src = d.vid LEFT JOIN recurring.d AS r ON r.vid = e.dst WHERE r.dist IS NULL OR d.dist + e.w < r.dist GROUP BY e.dst)
    SELECT vid, dist FROM d"""


def bfs(edges: str, sources: list[int], most: int = 64) -> str:
    """(vid, depth) by levels, one row for each reached vertex."""
    start = ", ".join(f"({s}, 0)" for s in sources)
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({edges})),
    d(vid, depth) USING KEY (vid) AS (
      SELECT CAST(v AS BIGINT), CAST(x AS INTEGER) FROM (VALUES {start}) t(v, x)
      UNION
      SELECT e.dst, CAST(min(d.depth) + 1 AS INTEGER) FROM d JOIN e ON e.src = d.vid LEFT JOIN recurring.d AS r ON r.vid = e.dst WHERE r.vid IS NULL AND d.depth < {most} GROUP BY e.dst)
    SELECT vid, depth FROM d"""


def vertices(edges: str) -> str:
    return f"SELECT DISTINCT src AS vid FROM ({edges}) UNION SELECT DISTINCT dst FROM ({edges})"


def pagerank(edges: str, rounds: int, fixed: bool = True) -> str:
    """A chain of rounds over symmetric edges."""
    out = [f"e AS MATERIALIZED (SELECT src, dst FROM ({sym(edges)}))", "v AS MATERIALIZED (SELECT src AS vid, count(*) AS deg FROM e GROUP BY src)", "n AS (SELECT count(*) AS n FROM v)"]
    if fixed:
        out.append("r0 AS (SELECT vid, deg, CAST(1000000000000 // n AS BIGINT) AS rank FROM v, n)")
    else:
        out.append("r0 AS (SELECT vid, deg, 1.0::DOUBLE / n AS rank FROM v, n)")
    for i in range(rounds):
        share = f"sum(r{i}.rank // r{i}.deg)" if fixed else f"sum(r{i}.rank / r{i}.deg)"
        new = "CAST(15 * 1000000000000 // n // 100 + (85 * s) // 100 AS BIGINT)" if fixed else "0.15::DOUBLE / n + 0.85 * s"
        out.append(f"r{i + 1} AS MATERIALIZED (SELECT v.vid, v.deg, {new} AS rank FROM v JOIN (SELECT e.dst AS vid, {share} AS s FROM e JOIN r{i} ON r{i}.vid = e.src GROUP BY e.dst) u USING (vid), n)")
    return f"WITH {', '.join(out)} SELECT vid, rank FROM r{rounds}"


def label_propagation(edges: str, rounds: int) -> str:
    out = [f"e AS MATERIALIZED (SELECT src, dst FROM ({sym(edges)}))", "r0 AS (SELECT DISTINCT src AS vid, src AS label FROM e)"]
    for i in range(rounds):
        out.append(f"r{i + 1} AS MATERIALIZED (SELECT vid, label FROM (SELECT vid, label, row_number() OVER (PARTITION BY vid ORDER BY c DESC, label) AS k FROM (SELECT e.dst AS vid, r{i}.label, count(*) AS c FROM e JOIN r{i} ON r{i}.vid = e.src GROUP BY ALL)) WHERE k = 1)")
    return f"WITH {', '.join(out)} SELECT vid, label FROM r{rounds}"


def wcc_metrics(edges: str, steps: int, parts: int, block: int = 1 << 20) -> str:
    """(step, pid, edges_scanned, edges_useful, active_in, active_out, edges_blocks) of the first supersteps of a full scan.

    edges_blocks: the edges of blocks of about `block` edges, in order of source, that hold any of an active vertex.
    """
    out = [
        f"e AS MATERIALIZED (SELECT src, dst FROM ({sym(edges)}))",
        f"d AS MATERIALIZED (SELECT src AS vid, CAST((src // 16) % {parts} AS INTEGER) AS pid, count(*) AS deg FROM e GROUP BY src)",
        f"v AS MATERIALIZED (SELECT vid, pid, deg, (sum(deg) OVER (PARTITION BY pid ORDER BY vid) - deg) // {block} AS block FROM d)",
        "s0 AS (SELECT vid, pid, deg, block, vid AS label, true AS active FROM v)",
    ]
    for i in range(steps):
        out.append(f"s{i + 1} AS MATERIALIZED (SELECT s.vid, s.pid, s.deg, s.block, least(s.label, coalesce(u.m, s.label)) AS label, coalesce(u.m < s.label, false) AS active FROM s{i} s LEFT JOIN (SELECT e.dst AS vid, min(a.label) AS m FROM e JOIN s{i} a ON a.vid = e.src WHERE a.active GROUP BY e.dst) u USING (vid))")
        out.append(f"b{i + 1} AS (SELECT a.pid, a.block, sum(a.deg) AS scanned, sum(CASE WHEN a.active THEN a.deg ELSE 0 END) AS useful, count_if(a.active) AS active_in, count_if(b.active) AS active_out FROM s{i} a JOIN s{i + 1} b USING (vid) GROUP BY a.pid, a.block)")
        out.append(f"m{i + 1} AS (SELECT CAST({i + 1} AS INTEGER) AS step, pid, CAST(sum(scanned) AS BIGINT) AS edges_scanned, CAST(sum(useful) AS BIGINT) AS edges_useful, CAST(sum(active_in) AS BIGINT) AS active_in, CAST(sum(active_out) AS BIGINT) AS active_out, CAST(sum(CASE WHEN useful > 0 THEN scanned ELSE 0 END) AS BIGINT) AS edges_blocks FROM b{i + 1} GROUP BY pid)")
    return f"WITH {', '.join(out)} " + " UNION ALL ".join(f"SELECT * FROM m{i + 1}" for i in range(steps))


def all_pairs(edges: str) -> str:
    return f"""WITH RECURSIVE e AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({sym(edges)})),
    d(source, vid, depth) USING KEY (source, vid) AS (
      SELECT DISTINCT src, src, CAST(0 AS INTEGER) FROM e
      UNION
      SELECT d.source, e.dst, CAST(min(d.depth) + 1 AS INTEGER) FROM d JOIN e ON e.src = d.vid LEFT JOIN recurring.d AS r ON r.source = d.source AND r.vid = e.dst WHERE r.vid IS NULL GROUP BY d.source, e.dst)
    SELECT source, vid, depth FROM d"""


def independent_set(edges: str, rounds: int = 16) -> str:
    """The set that entering by priority gives, whatever the rounds: unrolled over more than it needs."""
    out = [f"e AS MATERIALIZED (SELECT DISTINCT src, dst FROM ({sym(edges)}) WHERE src <> dst)", "v AS MATERIALIZED (SELECT DISTINCT src AS vid, (src * 48271 + 11) % 2147483647 AS p FROM e)", "u0 AS (SELECT * FROM v)"]
    for i in range(rounds):
        out.append(f"i{i} AS MATERIALIZED (SELECT a.vid FROM u{i} a WHERE NOT EXISTS (SELECT 1 FROM e JOIN u{i} b ON b.vid = e.dst WHERE e.src = a.vid AND (b.p < a.p OR b.p = a.p AND b.vid < a.vid)))")
        out.append(f"u{i + 1} AS MATERIALIZED (SELECT * FROM u{i} a WHERE a.vid NOT IN (SELECT vid FROM i{i}) AND a.vid NOT IN (SELECT e.dst FROM e JOIN i{i} x ON x.vid = e.src))")
    inside = " UNION ALL ".join(f"SELECT vid FROM i{i}" for i in range(rounds))
    return f"WITH {', '.join(out)}, m AS ({inside}) SELECT v.vid, m.vid IS NOT NULL AS in_set FROM v LEFT JOIN m USING (vid)"


def median_label(edges: str, rounds: int) -> str:
    out = [f"e AS MATERIALIZED (SELECT src, dst FROM ({sym(edges)}))", "r0 AS (SELECT DISTINCT src AS vid, src AS label FROM e)"]
    for i in range(rounds):
        out.append(f"r{i + 1} AS MATERIALIZED (SELECT e.dst AS vid, list_sort(list(r{i}.label))[(count(*) + 1) // 2] AS label FROM e JOIN r{i} ON r{i}.vid = e.src GROUP BY e.dst)")
    return f"WITH {', '.join(out)} SELECT vid, label FROM r{rounds}"
