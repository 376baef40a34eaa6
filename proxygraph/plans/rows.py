"""Relational rows over a partitioned graph, each one SQL text for both engines, or one for either where dialects differ.

Views: e (src, dst, w), asg (src, dst, w, host), own (id, host), and the tables pages, orders and events.
"""

from __future__ import annotations

import re

#: Row -> text, or (Spark text, DuckDB text).
TEXTS: dict[str, str | tuple[str, str]] = {
    "block_coordinates": "SELECT src, dst, host % 2 AS grid_col, CAST((host - host % 2) / 2 AS INT) AS grid_row FROM asg",
    "weight_filter": "SELECT src, dst, w FROM e WHERE w BETWEEN 10 AND 20 AND src NOT IN (0, 1, 2) AND w IS DISTINCT FROM 15",
    "induced_subgraph": "SELECT src, dst, w FROM e WHERE src IN (SELECT id FROM own WHERE host < 4) AND dst IN (SELECT id FROM own WHERE host < 4)",
    "hub_owners": "SELECT /*+ BROADCAST(h) */ own.id, host, d FROM own JOIN (SELECT src AS id, count(*) AS d FROM e GROUP BY src ORDER BY d DESC, src LIMIT 20) h ON own.id = h.id",
    "merge_join": "SELECT /*+ MERGE(own) */ own.host AS owner, count(*) AS edges FROM e JOIN own ON e.dst = own.id GROUP BY own.host",
    "hash_join": "SELECT /*+ SHUFFLE_HASH(own) */ own.host AS owner, sum(w) + 0 AS weight FROM e JOIN own ON e.src = own.id GROUP BY own.host",
    "range_join": "SELECT own.id, b.host FROM own JOIN (SELECT host, min(id) AS lo, max(id) AS hi FROM own GROUP BY host) b ON own.id BETWEEN b.lo AND b.hi",
    "host_pairs": "SELECT a.host AS a, b.host AS b, a.c - b.c AS more FROM (SELECT host, count(*) AS c FROM asg GROUP BY host) a JOIN (SELECT host, count(*) AS c FROM asg GROUP BY host) b ON a.c > b.c",
    "full_outer": "SELECT coalesce(o.id, i.id) AS id, o.c AS out_deg, i.c AS in_deg FROM (SELECT src AS id, count(*) AS c FROM e WHERE w > 25 GROUP BY src) o FULL OUTER JOIN (SELECT dst AS id, count(*) AS c FROM e WHERE w > 25 GROUP BY dst) i ON o.id = i.id",
    "no_heavy_edge": "SELECT id FROM own WHERE NOT EXISTS (SELECT 1 FROM e WHERE e.src = own.id AND w > 40)",
    "as_of_event": "SELECT event_id, lag(event_id) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS earlier FROM events",
    "second_neighbours": "SELECT a.src, count(DISTINCT b.dst) AS reach FROM e a JOIN e b ON a.dst = b.src WHERE a.w >= 40 AND b.w >= 40 GROUP BY a.src",
    "top_neighbours": "SELECT src, dst, place FROM (SELECT src, dst, CAST(row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS BIGINT) AS place FROM e) t WHERE place <= 3",
    "two_level_sum": "SELECT dst, max(c) AS most, count(*) AS hosts FROM (SELECT host, dst, count(*) AS c FROM asg GROUP BY host, dst) t GROUP BY dst",
    "hosts_of_node": "SELECT src, count(DISTINCT host) AS hosts FROM asg GROUP BY src",
    "host_ranks": "SELECT host, CAST(rank() OVER (ORDER BY c DESC) AS BIGINT) AS r, CAST(dense_rank() OVER (ORDER BY c DESC) AS BIGINT) AS d, CAST(ntile(4) OVER (ORDER BY c DESC, host) AS BIGINT) AS quarter FROM (SELECT host, count(*) AS c FROM asg GROUP BY host) t",
    "running_edges": "SELECT host, c, coalesce(lag(c) OVER (ORDER BY host), 0) AS before, round(avg(c) OVER (ORDER BY host ROWS BETWEEN 1 PRECEDING AND 1 FOLLOWING), 6) AS smooth FROM (SELECT host, count(*) AS c FROM asg GROUP BY host) t",
    "heavy_edges": "SELECT src, dst, w FROM e ORDER BY w DESC, src, dst LIMIT 25",
    "two_way_edges": "SELECT src, dst FROM e INTERSECT SELECT dst, src FROM e",
    "one_way_edges": "SELECT src, dst FROM e EXCEPT SELECT dst, src FROM e",
    "hash_sample": "SELECT src, dst FROM e WHERE (src * 1000003 + dst * 7919) % 100 < 10",
    "page_hosts": "SELECT lower(regexp_extract(url, '^https?://([^/]+)', 1)) AS site, count(*) AS pages FROM pages GROUP BY 1",
    "order_months": "SELECT CAST(extract(YEAR FROM o_orderdate) AS BIGINT) AS y, CAST(extract(MONTH FROM o_orderdate) AS BIGINT) AS m, count(*) AS orders FROM orders GROUP BY 1, 2",
    "weight_geomean": "SELECT host, round(exp(avg(ln(w))), 6) AS geomean, CAST(sum(w % 8) AS BIGINT) AS low_bits FROM asg GROUP BY host",
    "neighbour_lists": (
        "SELECT src, array_join(transform(sort_array(collect_list(dst)), x -> string(x)), ',') AS nbrs FROM e GROUP BY src",
        "SELECT src, string_agg(CAST(dst AS VARCHAR), ',' ORDER BY dst) AS nbrs FROM e GROUP BY src",
    ),
    "heaviest_neighbour": (
        "SELECT src, m.w AS w, -m.d AS dst FROM (SELECT src, max(struct(w, -dst AS d)) AS m FROM e GROUP BY src)",
        "SELECT src, w, dst FROM (SELECT src, dst, w, row_number() OVER (PARTITION BY src ORDER BY w DESC, dst) AS r FROM e) WHERE r = 1",
    ),
    "event_keys": (
        "SELECT event_id, CAST(get_json_object(props, '$.k') AS BIGINT) AS k FROM events",
        "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events",
    ),
    "null_rules": "SELECT id, coalesce(nullif(host, 0), -1) AS host, CASE WHEN id % 2 = 0 THEN 'even' ELSE 'odd' END AS parity FROM own",
    "load_statistics": "SELECT round(stddev_pop(c), 6) AS spread, round(corr(c, host), 6) AS trend, max(c) AS most FROM (SELECT host, count(*) AS c FROM asg GROUP BY host) t",
    "triangles": "SELECT count(*) AS closed FROM e a JOIN e b ON a.dst = b.src JOIN e c ON b.dst = c.src AND c.dst = a.src WHERE a.src < a.dst AND a.src < b.dst",
    "above_average": "SELECT src, count(*) AS c FROM e GROUP BY src HAVING count(*) > (SELECT 1.0 * count(*) / count(DISTINCT src) FROM e)",
}
NAMES = tuple(TEXTS)

_VIEW = re.compile(r"\b(FROM|JOIN)\s+(e|asg|own|pages|orders|events)\b")


def spark_text(name: str) -> str:
    text = TEXTS[name] if isinstance(TEXTS[name], str) else TEXTS[name][0]
    return _VIEW.sub(lambda m: f"{m[1]} rel_{m[2]}" + ("" if _aliased(text, m.end()) else f" {m[2]}"), text)


def _aliased(text: str, at: int) -> bool:
    """Whether a one-letter alias follows."""
    return bool(re.match(r"\s+[abc]\b", text[at:]))


def duckdb_text(name: str, ctes: str) -> str:
    text = TEXTS[name] if isinstance(TEXTS[name], str) else TEXTS[name][1]
    return f"{ctes}\n{text.replace('sum(w) + 0 AS weight', 'CAST(sum(w) AS BIGINT) AS weight')}"


def others(oracle, hosts: int) -> dict[str, str]:
    """SQL of the rows that are not SQL in Spark."""
    cart = oracle.placement("basket", "cart", hosts)
    mirrors = f"{cart},\n{oracle.PROX},\nmi AS (SELECT px.host, own.host AS owner, has_in, has_out FROM px JOIN own USING (id) WHERE NOT is_master)"
    shape = "SELECT h AS hosts, (SELECT max(f) FROM range(1, h + 1) t(f) WHERE f * f <= h AND h % f = 0) AS c FROM (SELECT DISTINCT CAST(l_quantity AS INTEGER) AS h FROM lineitem)"
    grid = f"SELECT hosts, CAST(host AS INTEGER) AS host, CAST(host // c AS INTEGER) AS grid_row, CAST(host % c AS INTEGER) AS grid_col FROM (SELECT hosts, c, unnest(range(hosts)) AS host FROM ({shape}))"
    return {
        "q_rel_pivot_phases": f"{mirrors},\nm2 AS (SELECT host, 1 AS r, 0 AS b FROM mi WHERE has_in UNION ALL SELECT owner, 0, 1 FROM mi WHERE has_out)\nSELECT host, CAST(sum(r) AS BIGINT) AS reduce, CAST(sum(b) AS BIGINT) AS broadcast FROM m2 GROUP BY host",
        "q_rel_layout_by_host": f"{cart}\nSELECT host, CAST(1 AS BIGINT) AS parts, count(*) AS edges FROM asg GROUP BY host",
        "q_udf_host_of_edge": oracle.assign("basket", "bvc", hosts),
        "q_udf_grid_layout": grid,
        "q_src_partition_store": f"{cart}\nSELECT host, edges, nodes FROM (SELECT host, count(*) AS edges FROM asg GROUP BY host) JOIN (SELECT host, count(*) AS nodes FROM own GROUP BY host) USING (host) WHERE host IN (1, 4)",
        "q_stream_static_join": f"{cart}\nSELECT event_id, user_id AS src, host FROM events JOIN own ON own.id = user_id",
        "q_stream_interval_join": "SELECT a.event_id AS first_id, b.event_id AS next_id, a.user_id AS src FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR",
        "q_stream_degrees": "SELECT user_id AS src, count(*) AS degree, count(*) >= 50 AS hub FROM events GROUP BY user_id",
    }
