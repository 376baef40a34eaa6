"""DuckDB SQL that states the same questions relationally, for checking the engine."""

from __future__ import annotations

from ..functions.model import grid_shape

_MIX = "SELECT {keep}, xor(y3, y3 >> 13) AS x FROM (SELECT *, (y2 * 1103515245 + 12345) % 2147483648 AS y3 FROM (SELECT *, xor(y1, y1 >> 15) AS y2 FROM (SELECT *, (y0 * 1103515245 + 12345) % 2147483648 AS y1 FROM ({src}))))"

_RMAT_STEP = _MIX.format(keep="a, b, k", src="SELECT a, b, k, (x + 40503 * k) % 2147483648 AS y0 FROM r WHERE k < (SELECT s FROM sc)")

CARRIERS = {
    "rmat": f"""sc AS (SELECT CAST(floor(log2(count(*) / 16.0)) AS BIGINT) AS s FROM lineitem),
r(x, a, b, k) AS (
  SELECT (l_orderkey * 1000003 + l_partkey * 7919 + l_suppkey * 104729 + l_linenumber * 31) % 2147483648, CAST(0 AS BIGINT), CAST(0 AS BIGINT), CAST(0 AS BIGINT) FROM lineitem
  UNION ALL
  SELECT x, a * 2 + CASE WHEN (x >> 8) % 100 >= 76 THEN 1 ELSE 0 END,
         b * 2 + CASE WHEN ((x >> 8) % 100 >= 57 AND (x >> 8) % 100 < 76) OR (x >> 8) % 100 >= 95 THEN 1 ELSE 0 END, k + 1 FROM ({_RMAT_STEP})),
m AS (SELECT s, CAST(1 AS BIGINT) << s AS size, xor(81007 % (CAST(1 AS BIGINT) << s), 0) | 1 AS mul FROM sc),
e AS (SELECT DISTINCT (a * mul + 12345) % size AS src, (b * mul + 12345) % size AS dst, CAST(1 AS BIGINT) AS w FROM r, m WHERE k = s AND a <> b),
nn AS (SELECT size AS n FROM m)""",
    "basket": """li AS (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS dst,
  CAST(l_quantity AS BIGINT) AS q FROM lineitem),
e AS (SELECT src, dst, min(q) AS w FROM li WHERE dst IS NOT NULL AND src <> dst GROUP BY src, dst),
nn AS (SELECT count(*) AS n FROM part)""",
    "trade": """cn AS (SELECT count(*) AS c FROM customer),
e AS (SELECT o_custkey AS src, l_suppkey + c AS dst, CAST(sum(l_quantity) AS BIGINT) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey, cn GROUP BY 1, 2),
nn AS (SELECT c + (SELECT count(*) FROM supplier) AS n FROM cn)""",
}

CARRIERS |= {
    "chain": """ev AS (SELECT event_id AS src, ts, lead(event_id) OVER w AS dst, lead(ts) OVER w AS later FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)),
e AS (SELECT src, dst, greatest(date_sub('second', ts, later), 1) AS w FROM ev WHERE dst IS NOT NULL),
nn AS (SELECT count(*) AS n FROM events)""",
    "handoff": """ev AS (SELECT user_id AS src, lead(user_id) OVER (PARTITION BY date_trunc('hour', ts) ORDER BY ts, event_id) AS dst FROM events),
e AS (SELECT DISTINCT src, dst, CAST(1 AS BIGINT) AS w FROM ev WHERE src <> dst),
nn AS (SELECT max(user_id) + 1 AS n FROM events)""",
    "sparse_op": """li AS (SELECT DISTINCT l_orderkey AS src, l_partkey + (SELECT count(*) FROM orders) AS dst FROM lineitem WHERE l_quantity >= 49),
pos AS (SELECT key, row_number() OVER (ORDER BY key) - 1 AS id FROM (SELECT src AS key FROM li UNION SELECT dst FROM li)),
e AS (SELECT a.id AS src, b.id AS dst, CAST(1 AS BIGINT) AS w FROM li JOIN pos a ON a.key = src JOIN pos b ON b.key = dst),
nn AS (SELECT count(*) AS n FROM pos)""",
    "doclines": """li AS (SELECT doc_id AS src, unnest(string_split(text, chr(10))) AS name FROM documents),
e AS (SELECT DISTINCT src, (SELECT count(*) FROM documents) + dense_rank() OVER (ORDER BY name) - 1 AS dst, CAST(1 AS BIGINT) AS w FROM li WHERE length(name) >= 20),
nn AS (SELECT (SELECT count(*) FROM documents) + count(DISTINCT dst) AS n FROM e)""",
    "web": """li AS (SELECT page_id AS src, unnest(regexp_extract_all(html, 'href="([^"]*)"', 1)) AS name FROM pages),
e AS (SELECT DISTINCT src, (SELECT count(*) FROM pages) + dense_rank() OVER (ORDER BY name) - 1 AS dst, CAST(1 AS BIGINT) AS w FROM li),
nn AS (SELECT (SELECT count(*) FROM pages) + count(DISTINCT dst) AS n FROM e)""",
}

CARRIERS["rmat_sym"] = CARRIERS["rmat"].replace("e AS (SELECT DISTINCT", "e0 AS (SELECT DISTINCT") + ",\ne AS (SELECT src, dst, min(w) AS w FROM (SELECT src, dst, w FROM e0 UNION ALL SELECT dst, src, w FROM e0) GROUP BY 1, 2)"

_DEG = """nodes AS (SELECT unnest(range(n)) AS id FROM nn),
deg AS (SELECT id, (SELECT n FROM nn) AS n, coalesce(o.c, 0) AS od, coalesce(i.c, 0) AS idg FROM nodes LEFT JOIN (SELECT src, count(*) AS c FROM e GROUP BY 1) o ON id = o.src LEFT JOIN (SELECT dst, count(*) AS c FROM e GROUP BY 1) i ON id = i.dst)"""


def _blocks(name: str, col: str, p: int) -> str:
    prefix = f"coalesce(sum({col}) OVER (ORDER BY id ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0)"
    return f"{name} AS (SELECT id, CAST(least({p - 1}, CAST({prefix} AS BIGINT) * {p} // (SELECT count(*) FROM e)) AS INTEGER) AS host FROM deg)"


def placement(carrier: str, policy: str, p: int) -> str:
    """CTEs up to asg(src, dst, w, host) and own(id, host)."""
    r, c = grid_shape(p)
    ends = "JOIN own s ON e.src = s.id JOIN own d ON e.dst = d.id"
    own = _blocks("own", "idg" if policy in ("iec", "hvc") else "od", p)
    if policy == "bvc":
        own = f"own AS (SELECT id, CAST(id * {p} // n AS INTEGER) AS host FROM deg)"
    rule = {
        "oec": f"SELECT src, dst, w, s.host FROM e {ends}",
        "iec": f"SELECT src, dst, w, d.host FROM e {ends}",
        "hvc": f"SELECT src, dst, w, CASE WHEN g.idg * g.n > 4 * (SELECT count(*) FROM e) THEN s.host ELSE d.host END AS host FROM e {ends} JOIN deg g ON g.id = dst",
        "bvc": f"SELECT src, dst, w, CAST((src * {r} // n) * {c} + dst * {c} // n AS INTEGER) AS host FROM e, nn",
        "cart": f"SELECT src, dst, w, CAST((s.host // {c}) * {c} + d.host % {c} AS INTEGER) AS host FROM e {ends}",
        "random": "SELECT src, dst, w, CAST(x % {p} AS INTEGER) AS host FROM ({mix})".format(p=p, mix=_MIX.format(keep="src, dst, w", src="SELECT src, dst, w, (src * 1000003 + dst * 7919) % 2147483648 AS y0 FROM e")),
    }.get(policy)
    if policy == "jvc":
        rule = f"""SELECT e.src, e.dst, e.w, CAST((s.host // {c}) * {c} + j.cb % {c} AS INTEGER) AS host FROM e {ends} JOIN
(SELECT rb, dst, least({p - 1}, CAST(coalesce(sum(x) OVER (PARTITION BY rb ORDER BY dst ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) * {p} // CAST(sum(x) OVER (PARTITION BY rb) AS BIGINT)) AS cb
 FROM (SELECT s2.host AS rb, e2.dst, count(*) AS x FROM e e2 JOIN own s2 ON e2.src = s2.id GROUP BY 1, 2)) j ON j.rb = s.host AND j.dst = e.dst"""
    return f"WITH RECURSIVE {CARRIERS[carrier]},\n{_DEG},\n{own},\nasg AS MATERIALIZED ({rule})"


PROX = """px AS (SELECT id, host, bool_or(m) AS is_master, bool_or(i) AS has_in, bool_or(o) AS has_out FROM (
  SELECT src AS id, host, FALSE AS m, FALSE AS i, TRUE AS o FROM asg UNION ALL SELECT dst, host, FALSE, TRUE, FALSE FROM asg UNION ALL SELECT id, host, TRUE, FALSE, FALSE FROM own) GROUP BY 1, 2)"""


def assign(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + "\nSELECT src, dst, host FROM asg"


def balance(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f"\nSELECT CAST(sum(c) AS BIGINT) AS edges, max(c) AS max_edges, round(CAST(max(c) * {p} AS DOUBLE) / CAST(sum(c) AS DOUBLE), 6) AS balance FROM (SELECT host, count(*) AS c FROM asg GROUP BY 1)"


def replication(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f",\n{PROX}\nSELECT CAST(sum(r) AS BIGINT) AS proxies, count(*) AS nodes, round(CAST(sum(r) AS DOUBLE) / count(*), 6) AS avg_replication, max(r) AS max_replication FROM (SELECT id, count(*) AS r FROM px GROUP BY 1)"


def partners(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f""",\n{PROX}
SELECT phase, from_host, to_host, count(*) AS n FROM (
  SELECT 'reduce' AS phase, px.host AS from_host, own.host AS to_host FROM px JOIN own USING (id) WHERE NOT is_master AND has_in
  UNION ALL SELECT 'broadcast', own.host, px.host FROM px JOIN own USING (id) WHERE NOT is_master AND has_out) GROUP BY 1, 2, 3"""


SOURCE = "src0 AS (SELECT src AS id FROM e GROUP BY src ORDER BY count(*) DESC, src LIMIT 1)"
LEVELS = "bf(id, level) AS (SELECT id, 0 FROM src0 UNION SELECT dst, level + 1 FROM bf JOIN e ON e.src = bf.id WHERE level < 12),\nlv AS (SELECT id, min(level) AS level FROM bf GROUP BY id)"


def bfs(carrier: str, depth: int = 12) -> str:
    return f"WITH RECURSIVE {CARRIERS[carrier]},\n{SOURCE},\n{LEVELS.replace('level < 12', f'level < {depth}')}\nSELECT id, level FROM lv"


def dense_edges(order: str, seed: int = 1) -> str:
    line = "key" if order == "natural" else f"md5('{seed}:' || key), key"
    return f"""WITH li AS (SELECT o_custkey AS src, l_partkey + 1000000007 AS dst, sum(CAST(l_quantity AS BIGINT)) AS w FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1, 2),
pos AS (SELECT key, row_number() OVER (ORDER BY {line}) - 1 AS id FROM (SELECT src AS key FROM li UNION SELECT dst FROM li))
SELECT a.id AS src, b.id AS dst, CAST(w AS BIGINT) AS w FROM li JOIN pos a ON a.key = src JOIN pos b ON b.key = dst"""


def simplified(loops: str, combine: str) -> str:
    value = "count(*)" if combine == "count" else f"CAST({combine}(w) AS BIGINT)"
    where = " AND src <> dst" if loops == "drop" else ""
    return f"""SELECT src, dst, {value} AS w FROM (SELECT l_partkey AS src, lead(l_partkey) OVER (PARTITION BY l_orderkey ORDER BY l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) AS dst, CAST(l_quantity AS BIGINT) AS w
FROM lineitem) WHERE dst IS NOT NULL{where} GROUP BY 1, 2"""


def scattered(carrier: str, a: int, b: int) -> str:
    return f"WITH RECURSIVE {CARRIERS[carrier]},\nz AS (SELECT CAST(1 AS BIGINT) << CAST(ceil(log2(n)) AS BIGINT) AS size FROM nn)\nSELECT (src * {a} + {b}) % size AS src, (dst * {a} + {b}) % size AS dst, w FROM e, z"


def bfs_messages(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f""",\n{PROX},\n{SOURCE},\n{LEVELS},
cd AS (SELECT dst AS id, host, min(level) + 1 AS cand FROM asg JOIN lv ON lv.id = src GROUP BY 1, 2)
SELECT 'reduce' AS phase, count(*) AS messages FROM px JOIN lv USING (id) JOIN cd USING (id, host) WHERE NOT is_master AND (cand = level OR NOT has_out)
UNION ALL SELECT 'broadcast', count(*) FROM px JOIN lv USING (id) WHERE NOT is_master AND has_out"""


def sssp(carrier: str) -> str:
    return f"""WITH RECURSIVE {CARRIERS[carrier]},\n{SOURCE},
ss(id, dist) USING KEY (id) AS (SELECT id, CAST(0 AS BIGINT) FROM src0 UNION
  SELECT e.dst, min(ss.dist + e.w) FROM ss JOIN e ON e.src = ss.id LEFT JOIN recurring.ss old ON old.id = e.dst GROUP BY e.dst HAVING min(ss.dist + e.w) < coalesce(min(old.dist), 9000000000000))
SELECT id, dist FROM ss"""


def pagerank(carrier: str, rounds: int) -> str:
    text = f"WITH RECURSIVE {CARRIERS[carrier]},\n{_DEG},\np0 AS (SELECT id, CAST(1.0 AS DOUBLE) / n AS rank FROM deg)"
    for k in range(1, rounds + 1):
        text += f",\np{k} AS MATERIALIZED (SELECT d.id, CAST(0.15 AS DOUBLE) / d.n + CAST(0.85 AS DOUBLE) * coalesce(g.g, 0) AS rank FROM deg d LEFT JOIN (SELECT e.dst, sum(p.rank / s.od) AS g FROM e JOIN p{k - 1} p ON p.id = e.src JOIN deg s ON s.id = e.src GROUP BY 1) g ON g.dst = d.id)"
    return text + f"\nSELECT id, round(rank, 8) AS rank FROM p{rounds}"


def properties(carrier: str) -> str:
    return f"WITH RECURSIVE {CARRIERS[carrier]},\n{_DEG}\nSELECT count(*) AS nodes, (SELECT count(*) FROM e) AS edges, round(CAST((SELECT count(*) FROM e) AS DOUBLE) / count(*), 6) AS edges_per_node, max(od) AS max_out, max(idg) AS max_in, 8 * (count(*) + 1 + (SELECT count(*) FROM e)) AS csr_bytes FROM deg"


def sync_bfs(carrier: str, policy: str, p: int) -> str:
    """Messages of aware, gas and full synchronisation; a mirror sends in every round in which it has a candidate."""
    return placement(carrier, policy, p) + f""",\n{PROX},\n{SOURCE},\n{LEVELS},
mi AS MATERIALIZED (SELECT px.id, px.host, own.host AS owner, has_in, has_out FROM px JOIN own USING (id) WHERE NOT is_master),
held AS (SELECT DISTINCT level + 1 AS round, dst AS id, asg.host FROM asg JOIN lv ON lv.id = src),
msg AS (SELECT 'aware' AS sync, 'reduce' AS phase, mi.host AS a, owner AS b FROM held JOIN mi USING (id, host)
  UNION ALL SELECT 'aware', 'broadcast', owner, host FROM lv JOIN mi USING (id) WHERE has_out
  UNION ALL SELECT 'gas', 'reduce', mi.host, owner FROM (SELECT DISTINCT round, id FROM held) JOIN mi USING (id)
  UNION ALL SELECT 'gas', 'broadcast', owner, host FROM lv JOIN mi USING (id)
  UNION ALL SELECT 'full', 'reduce', host, owner FROM mi, range((SELECT max(level) + 1 FROM lv))
  UNION ALL SELECT 'full', 'broadcast', owner, host FROM mi, range((SELECT max(level) + 1 FROM lv)))
SELECT sync, phase, count(*) AS messages, count(DISTINCT (a, b)) AS pairs FROM msg GROUP BY 1, 2"""


def sync_pr(carrier: str, policy: str, p: int, rounds: int) -> str:
    return placement(carrier, policy, p) + f""",\n{PROX},
mi AS (SELECT px.host, own.host AS owner, has_in, has_out FROM px JOIN own USING (id) WHERE NOT is_master)
SELECT 'reduce' AS phase, {rounds} * count(*) AS messages, count(DISTINCT (host, owner)) AS pairs FROM mi WHERE has_in HAVING count(*) > 0
UNION ALL SELECT 'broadcast', {rounds} * count(*), count(DISTINCT (owner, host)) FROM mi WHERE has_out HAVING count(*) > 0"""


def mirrors(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f""",\n{PROX},
rep AS (SELECT *, count(*) OVER (PARTITION BY id) AS r FROM px)
SELECT host, count(*) FILTER (is_master) AS masters, count(*) FILTER (NOT is_master AND has_in) AS in_mirrors, count(*) FILTER (NOT is_master AND has_out) AS out_mirrors, count(*) FILTER (r = 1) AS interior FROM rep GROUP BY host"""


def profile(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f",\n{PROX}\nSELECT r, count(*) AS nodes FROM (SELECT count(*) AS r FROM px GROUP BY id) GROUP BY r"


def dynamic_balance(carrier: str, names: tuple, p: int) -> str:
    def one(name: str) -> str:
        return f"""({placement(carrier, name, p)},\n{SOURCE},\n{LEVELS},
wk AS (SELECT level, host, count(*) AS c FROM asg JOIN lv ON lv.id = src GROUP BY 1, 2),
rd AS (SELECT level, max(c) AS most, sum(c) AS c FROM wk GROUP BY 1)
SELECT '{name}' AS policy, CAST(sum(c) AS BIGINT) AS edges_touched, round(CAST(sum(most) * {p} AS DOUBLE) / CAST(sum(c) AS DOUBLE), 6) AS balance FROM rd)"""

    return " UNION ALL ".join(f"SELECT * FROM {one(x)}" for x in names)


def moved(carrier: str, a: str, b: str, p: int) -> str:
    return f"""SELECT x.host AS from_host, y.host AS to_host, count(*) AS edges FROM ({placement(carrier, a, p)} SELECT * FROM asg) x
JOIN ({placement(carrier, b, p)} SELECT * FROM asg) y USING (src, dst) WHERE x.host <> y.host GROUP BY 1, 2"""


def two_hop(carrier: str) -> str:
    return f"WITH RECURSIVE {CARRIERS[carrier]},\n{_DEG}\nSELECT src, CAST(sum(od) AS BIGINT) AS paths FROM e JOIN deg ON id = dst GROUP BY src"


def _placed_events(p: int) -> str:
    _, c = grid_shape(p)
    row, col = f"(src * 7919 % 1024 * {p} // 1024)", f"(dst * 7919 % 1024 * {p} // 1024)"
    return f"SELECT *, CAST({row} // {c} * {c} + {col} % {c} AS INTEGER) AS host FROM (SELECT event_id, ts, user_id AS src, CAST(json_extract_string(props, '$.k') AS BIGINT) AS dst FROM events)"


def stream_assign(p: int) -> str:
    return f"SELECT event_id, src, dst, host FROM ({_placed_events(p)})"


def stream_windows(p: int) -> str:
    return f"SELECT epoch_us(date_trunc('day', ts)) AS start_us, host, count(*) AS edges FROM ({_placed_events(p)}) GROUP BY 1, 2"


def components(carrier: str) -> str:
    return f"""WITH RECURSIVE {CARRIERS[carrier]},\n{_DEG},
both_ways AS MATERIALIZED (SELECT src, dst FROM e UNION SELECT dst, src FROM e),
cc(id, c) USING KEY (id) AS (SELECT id, id FROM nodes UNION
  SELECT s.dst, min(cc.c) FROM cc JOIN both_ways s ON s.src = cc.id LEFT JOIN recurring.cc old ON old.id = s.dst GROUP BY s.dst HAVING min(cc.c) < min(old.c))
SELECT id, c AS component FROM cc"""


def betweenness(carrier: str, depth: int = 12) -> str:
    """Path counts and dependencies, one pair of tables a level."""
    text = f"WITH RECURSIVE {CARRIERS[carrier]},\n{_DEG},\n{SOURCE},\n{LEVELS},\ntight AS MATERIALIZED (SELECT src, dst, a.level AS l FROM e JOIN lv a ON a.id = src JOIN lv b ON b.id = dst WHERE b.level = a.level + 1),\ns0 AS (SELECT id, CAST(1 AS DOUBLE) AS s FROM src0)"
    for k in range(1, depth + 1):
        text += f",\ns{k} AS MATERIALIZED (SELECT dst AS id, sum(s) AS s FROM tight JOIN s{k - 1} ON s{k - 1}.id = src WHERE l = {k - 1} GROUP BY dst)"
    text += ",\nd{0} AS (SELECT id, s, CAST(0 AS DOUBLE) AS d FROM s{0})".format(depth)
    for k in range(depth - 1, -1, -1):
        text += f",\nd{k} AS MATERIALIZED (SELECT id, s, s * coalesce(x, 0) AS d FROM s{k} LEFT JOIN (SELECT src, sum((1 + d) / s) AS x FROM tight JOIN d{k + 1} ON d{k + 1}.id = dst WHERE l = {k} GROUP BY src) ON src = id)"
    every = " UNION ALL ".join(f"SELECT * FROM d{k}" for k in range(depth + 1))
    return text + f",\nbc AS ({every})\nSELECT nodes.id, round(coalesce(s, 0), 6) AS sigma, round(CASE WHEN nodes.id IN (SELECT id FROM src0) THEN 0 ELSE coalesce(d, 0) END, 6) AS delta FROM nodes LEFT JOIN bc USING (id)"


def static_rounds(carrier: str, names: tuple, p: int, rounds: int) -> str:
    return " UNION ALL ".join(f"SELECT * FROM ({placement(carrier, x, p)} SELECT '{x}' AS policy, CAST(sum(c) * {rounds} AS BIGINT) AS edges_touched, round(CAST(max(c) * {p} AS DOUBLE) / CAST(sum(c) AS DOUBLE), 6) AS balance FROM (SELECT host, count(*) AS c FROM asg GROUP BY 1))" for x in names)


def layout(carrier: str, policy: str, p: int) -> str:
    return placement(carrier, policy, p) + f"\nSELECT CAST(src * {p} // n AS INTEGER) AS row_block, CAST(dst * {p} // n AS INTEGER) AS col_block, host, count(*) AS edges FROM asg, nn GROUP BY 1, 2, 3"


def gas_vs_aware_bfs(carrier: str, p: int) -> str:
    """Messages of one bfs: mirrors that remember what they have seen, and all mirrors of a touched node."""
    one = "SELECT '{x}' AS policy, '{k}' AS sync, CAST(sum(messages) AS BIGINT) AS messages FROM ({q}){w}"
    return " UNION ALL ".join(one.format(x=x, k=k, q=q(carrier, x, p), w=w) for x in ("oec", "iec") for k, q, w in (("aware", bfs_messages, ""), ("gas", sync_bfs, " WHERE sync = 'gas'")))


def trace(app: str, rounds: int) -> str:
    """CTEs up to changed(round, id): sssp from the source, or cc from all nodes, one table a round."""
    start, on = ("SELECT id, CAST(0 AS BIGINT) AS v FROM src0", "c.v + w") if app == "sssp" else ("SELECT id, id AS v FROM nodes", "c.v")
    text = f"{SOURCE},\nc0 AS MATERIALIZED ({start}),\nv0 AS (SELECT * FROM c0)"
    for k in range(1, rounds + 1):
        text += f",\nc{k} AS MATERIALIZED (SELECT x.id, x.v FROM (SELECT dst AS id, min({on}) AS v FROM c{k - 1} c JOIN e ON src = c.id GROUP BY dst) x LEFT JOIN v{k - 1} o ON o.id = x.id WHERE o.v IS NULL OR x.v < o.v)"
        text += f",\nv{k} AS MATERIALIZED (SELECT id, min(v) AS v FROM (SELECT * FROM v{k - 1} UNION ALL SELECT * FROM c{k}) GROUP BY id)"
    return text + ",\nchanged AS MATERIALIZED (" + " UNION ALL ".join(f"SELECT {k} AS round, id FROM c{k}" for k in range(rounds + 1)) + ")"


def _carrier(app: str) -> tuple[str, int]:
    return ("basket", 20) if app == "sssp" else ("rmat_sym", 10)


def sync_traced(app: str, policy: str, p: int) -> str:
    carrier, rounds = _carrier(app)
    return placement(carrier, policy, p) + f""",\n{PROX},\n{trace(app, rounds)},
mi AS MATERIALIZED (SELECT px.id, px.host, own.host AS owner, has_in, has_out FROM px JOIN own USING (id) WHERE NOT is_master),
held AS (SELECT DISTINCT round + 1 AS round, dst AS id, asg.host FROM asg JOIN changed c ON c.id = src),
msg AS (SELECT 'reduce' AS phase, host AS a, owner AS b FROM held JOIN mi USING (id, host) UNION ALL SELECT 'broadcast', owner, host FROM changed JOIN mi USING (id) WHERE has_out)
SELECT phase, count(*) AS messages, count(DISTINCT (a, b)) AS pairs FROM msg GROUP BY 1"""


def dynamic_traced(app: str, names: tuple, p: int) -> str:
    carrier, rounds = _carrier(app)
    return " UNION ALL ".join(f"""SELECT * FROM ({placement(carrier, x, p)},\n{trace(app, rounds)},
wk AS (SELECT round, host, count(*) AS c FROM asg JOIN changed c ON c.id = src GROUP BY 1, 2),
rd AS (SELECT round, max(c) AS most, sum(c) AS c FROM wk GROUP BY 1)
SELECT '{x}' AS policy, CAST(sum(c) AS BIGINT) AS edges_touched, round(CAST(sum(most) * {p} AS DOUBLE) / CAST(sum(c) AS DOUBLE), 6) AS balance FROM rd)""" for x in names)


def replication_scaling(carrier: str, names: tuple, hosts: tuple) -> str:
    return " UNION ALL ".join(f"SELECT '{x}' AS policy, {h} AS hosts, avg_replication FROM ({replication(carrier, x, h)})" for x in names for h in hosts)


def round_volume(carrier: str, policy: str, p: int, b: int = 8) -> str:
    """Bytes of each round and phase: the least of explicit ids, a bitset and all values, by pair of hosts."""
    return placement(carrier, policy, p) + f""",\n{PROX},\n{SOURCE},\n{LEVELS},
mi AS MATERIALIZED (SELECT px.id, px.host, own.host AS owner, has_in, has_out FROM px JOIN own USING (id) WHERE NOT is_master),
msg AS (SELECT round, 'reduce' AS phase, host AS a, owner AS b, count(*) AS n FROM (SELECT DISTINCT level + 1 AS round, dst AS id, asg.host FROM asg JOIN lv ON lv.id = src) JOIN mi USING (id, host) GROUP BY ALL
  UNION ALL SELECT level, 'broadcast', owner, host, count(*) FROM lv JOIN mi USING (id) WHERE has_out GROUP BY ALL),
sh AS (SELECT 'reduce' AS phase, host AS a, owner AS b, count(*) AS k FROM mi WHERE has_in GROUP BY ALL UNION ALL SELECT 'broadcast', owner, host, count(*) FROM mi WHERE has_out GROUP BY ALL)
SELECT round, phase, CAST(sum(least(n * {8 + b}, CAST(ceil(k / 8.0) AS BIGINT) + n * {b}, k * {b})) AS BIGINT) AS bytes FROM msg JOIN sh USING (phase, a, b) GROUP BY ALL"""


def volume_classes(carrier: str, policy: str, p: int, low: int, high: int) -> str:
    return f"""SELECT class, count(*) AS rounds, round(100.0 * count(*) / sum(count(*)) OVER (), 2) AS percent FROM (
  SELECT CASE WHEN sum(bytes) <= {low} THEN 'low' WHEN sum(bytes) <= {high} THEN 'medium' ELSE 'high' END AS class FROM ({round_volume(carrier, policy, p)}) GROUP BY round) GROUP BY class"""


def pattern_table() -> str:
    shapes = ", ".join(f"('{p}', {h}, {2 if p != 'ec' else 1}, {n})" for h, (r, c) in ((8, (4, 2)), (32, (8, 4)), (256, (16, 16))) for p, n in (("ec", h - 1), ("hvc", 2 * h - 2), ("cart", r + c - 2)))
    return f"""SELECT l_returnflag, policy, hosts, phases, partners, CAST(hosts * partners AS BIGINT) AS messages, CAST(total // (hosts * partners) AS BIGINT) AS bytes_each
FROM (SELECT l_returnflag, CAST(8 * sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS total FROM lineitem GROUP BY 1), (VALUES {shapes}) t(policy, hosts, phases, partners)"""


def initial_cuts(carrier: str) -> str:
    return f"""SELECT app, policy, skew, CASE WHEN app = 'cc' THEN 'UE' WHEN app = 'pr' THEN CASE WHEN policy IN ('ec', 'hvc') AND skew = 'crawl' THEN 'OE' ELSE 'IE' END
  WHEN policy IN ('ec', 'hvc') AND skew = 'both' THEN 'IE' ELSE 'OE' END AS initial
FROM (SELECT CASE WHEN least(max_out, max_in) * nodes > 4 * edges THEN 'both' ELSE 'crawl' END AS skew FROM ({properties(carrier)})),
  (VALUES ('cc'), ('pr'), ('bfs'), ('sssp'), ('bc')) a(app), (VALUES ('ec'), ('hvc'), ('bvc'), ('jvc'), ('cart')) p(policy)"""


def cells(carriers: tuple, hosts: tuple, names: tuple) -> str:
    """Edges of the busiest host under an edge-cut, a Cartesian cut and the best of ``names``, by graph and number of hosts."""
    every = " UNION ALL ".join(f"SELECT '{g}' AS graph, {h} AS hosts, '{x}' AS policy, CAST(max(c) AS DOUBLE) AS most FROM (SELECT host, count(*) AS c FROM ({placement(g, x, h)} SELECT * FROM asg) GROUP BY host)" for g in carriers for h in hosts for x in names)
    return f"SELECT graph, hosts, max(most) FILTER (policy = 'oec') AS ec, max(most) FILTER (policy = 'cart') AS cart, min(most) AS best FROM ({every}) GROUP BY ALL"
