"""DuckDB fragments that the oracles are made of."""

from __future__ import annotations

CELLS = """ev AS (SELECT user_id, event_type, epoch_us(ts) // 1000000 AS s, epoch_us(ts) AS us FROM events),
wid AS (SELECT greatest(1, 90000000000 // count(DISTINCT user_id)) AS width FROM ev),
cells AS (SELECT DISTINCT ((s - 1704067200) // 259200)::INT AS t, us // width AS bucket, event_type, user_id AS node FROM ev, wid)"""
EDGES = CELLS + """,
edges AS (SELECT a.t, a.node AS src, b.node AS dst, count(*)::DOUBLE AS weight FROM cells a JOIN cells b ON a.t = b.t AND a.bucket = b.bucket AND a.event_type = b.event_type AND a.node < b.node GROUP BY ALL),
nodes AS (SELECT DISTINCT t, unnest([src, dst]) AS node FROM edges)"""
PARTS = """m AS (SELECT DISTINCT (year(o_orderdate) - 1995)::INT AS t, o_orderkey, l_partkey AS node FROM orders JOIN lineitem ON o_orderkey = l_orderkey),
edges AS (SELECT a.t, a.node AS src, b.node AS dst, count(*)::DOUBLE AS weight FROM m a JOIN m b ON a.o_orderkey = b.o_orderkey AND a.t = b.t AND a.node < b.node GROUP BY ALL),
nodes AS (SELECT DISTINCT t, unnest([src, dst]) AS node FROM edges)"""
_SIM = """,
adj AS (SELECT t, src AS node, dst AS nbr FROM edges UNION ALL SELECT t, dst, src FROM edges UNION ALL SELECT t, node, node FROM nodes),
deg AS (SELECT t, node, count(*) AS degree FROM adj GROUP BY ALL),
common AS (SELECT e.t, e.src, e.dst, count(*) AS common FROM edges e JOIN adj a ON a.t = e.t AND a.node = e.src JOIN adj b ON b.t = e.t AND b.node = e.dst AND b.nbr = a.nbr GROUP BY ALL),
sim AS (SELECT c.t, c.src, c.dst, c.common, p.degree AS deg_src, q.degree AS deg_dst, c.common / sqrt(p.degree * q.degree) AS sigma_raw
    FROM common c JOIN deg p ON p.t = c.t AND p.node = c.src JOIN deg q ON q.t = c.t AND q.node = c.dst)"""
SIM = EDGES + _SIM
SIM_PARTS = PARTS + _SIM


def smooth(alpha: float, eps: float, gap: float = 0.01, prior: str = "near", net: str = SIM, smoother: str = "blend") -> str:
    """CTEs up to stored(t, src, dst, kind, sigma_raw, v) by recursion over t, and smooth with sigma_s."""
    start = 0.0 if prior == "zero" else eps - gap
    value = lambda prev: f"{alpha} * (e.sigma_raw - {prev}) + {prev}" if smoother == "blend" else ("e.sigma_raw" if alpha > 0.5 else prev)
    prev = f"coalesce(p.v, CASE WHEN a.node IS NOT NULL AND b.node IS NOT NULL THEN 0 ELSE {start!r} END)"
    return net + f""",
stored AS (
    SELECT t, src, dst, 'first' AS kind, sigma_raw, sigma_raw AS v FROM sim WHERE t = (SELECT min(t) FROM sim)
    UNION ALL
    SELECT e.t, e.src, e.dst, CASE WHEN p.v IS NOT NULL THEN 'carried' WHEN a.node IS NOT NULL AND b.node IS NOT NULL THEN 'new_edge' ELSE 'attached' END, e.sigma_raw, {value(prev)}
    FROM (SELECT DISTINCT t FROM stored) s JOIN sim e ON e.t = s.t + 1 LEFT JOIN stored p ON p.src = e.src AND p.dst = e.dst
        LEFT JOIN nodes a ON a.t = s.t AND a.node = e.src LEFT JOIN nodes b ON b.t = s.t AND b.node = e.dst
),
smooth AS (SELECT t, src, dst, kind, sigma_raw, round(v, 9) AS sigma_s FROM stored)"""


CLUSTERS2 = """,
near AS (SELECT t, src AS x, dst AS y, sigma_s FROM smooth WHERE sigma_s >= {eps} UNION ALL SELECT t, dst, src, sigma_s FROM smooth WHERE sigma_s >= {eps}),
reach AS (SELECT t, x, y FROM near UNION SELECT r.t, r.x, n.y FROM reach r JOIN near n ON n.t = r.t AND n.x = r.y),
clusters AS (SELECT t, min(y) AS cluster_id, x AS node, 'core' AS role FROM reach GROUP BY t, x)"""
CLUSTERS3 = """,
near AS (SELECT t, src AS x, dst AS y, sigma_s FROM smooth WHERE sigma_s >= {eps} UNION ALL SELECT t, dst, src, sigma_s FROM smooth WHERE sigma_s >= {eps}),
core AS (SELECT t, x FROM near GROUP BY t, x HAVING count(*) + 1 >= 3),
tied AS (SELECT n.* FROM near n JOIN core a ON a.t = n.t AND a.x = n.x JOIN core b ON b.t = n.t AND b.x = n.y),
reach AS (SELECT t, x, x AS y FROM core UNION SELECT r.t, r.x, n.y FROM reach r JOIN tied n ON n.t = r.t AND n.x = r.y),
named AS (SELECT t, min(y) AS cluster_id, x AS node FROM reach GROUP BY t, x),
border AS (SELECT n.t, k.cluster_id, n.y AS node FROM near n JOIN named k ON k.t = n.t AND k.node = n.x ANTI JOIN core c ON c.t = n.t AND c.x = n.y
    QUALIFY row_number() OVER (PARTITION BY n.t, n.y ORDER BY n.sigma_s DESC, k.cluster_id) = 1),
clusters AS (SELECT t, cluster_id, node, 'core' AS role FROM named UNION ALL SELECT t, cluster_id, node, 'border' FROM border)"""
LINKS = """,
ce AS (SELECT e.t, e.src, e.dst FROM edges e JOIN edges p ON p.t = e.t - 1 AND p.src = e.src AND p.dst = e.dst),
cn AS (SELECT n.t, n.node FROM nodes n JOIN nodes p ON p.t = n.t - 1 AND p.node = n.node),
nn AS (SELECT n.t, p.cluster_id AS c_prev, n.cluster_id AS c_cur, count(*) AS n_node FROM clusters n JOIN clusters p ON p.t = n.t - 1 AND p.node = n.node GROUP BY ALL),
ee AS (SELECT e.t, a.cluster_id AS c_prev, c.cluster_id AS c_cur, count(*) AS n_edge FROM ce e JOIN clusters a ON a.t = e.t - 1 AND a.node = e.src JOIN clusters b ON b.t = e.t - 1 AND b.node = e.dst AND a.cluster_id = b.cluster_id
    JOIN clusters c ON c.t = e.t AND c.node = e.src JOIN clusters d ON d.t = e.t AND d.node = e.dst AND c.cluster_id = d.cluster_id GROUP BY ALL),
cell AS (SELECT nn.*, coalesce(n_edge, 0) AS n_edge, n_node + 2 * coalesce(n_edge, 0) AS links FROM nn LEFT JOIN ee USING (t, c_prev, c_cur)),
mp AS (SELECT t + 1 AS t, cluster_id, (SELECT count(*) FROM cn JOIN clusters x ON x.t = cn.t - 1 AND x.node = cn.node WHERE x.t = k.t AND x.cluster_id = k.cluster_id)
    + 2 * (SELECT count(*) FROM ce JOIN clusters x ON x.t = ce.t - 1 AND x.node = ce.src JOIN clusters y ON y.t = ce.t - 1 AND y.node = ce.dst AND y.cluster_id = x.cluster_id WHERE x.t = k.t AND x.cluster_id = k.cluster_id) AS links
    FROM (SELECT DISTINCT t, cluster_id FROM clusters) k WHERE t + 1 IN (SELECT t FROM cn)),
mc AS (SELECT t, cluster_id, (SELECT count(*) FROM cn JOIN clusters x ON x.t = cn.t AND x.node = cn.node WHERE x.t = k.t AND x.cluster_id = k.cluster_id)
    + 2 * (SELECT count(*) FROM ce JOIN clusters x ON x.t = ce.t AND x.node = ce.src JOIN clusters y ON y.t = ce.t AND y.node = ce.dst AND y.cluster_id = x.cluster_id WHERE x.t = k.t AND x.cluster_id = k.cluster_id) AS links
    FROM (SELECT DISTINCT t, cluster_id FROM clusters) k WHERE t IN (SELECT t FROM cn)),
tot AS (SELECT t, (SELECT count(*) FROM cn WHERE cn.t = k.t) + 2 * (SELECT count(*) FROM ce WHERE ce.t = k.t) AS links FROM (SELECT DISTINCT t FROM cn) k),
unit AS (SELECT c.*, c.links / q.links * ln(q.links * c.links / (p.links * r.links)) AS unit_mi FROM cell c JOIN mp p ON p.t = c.t AND p.cluster_id = c.c_prev JOIN mc r ON r.t = c.t AND r.cluster_id = c.c_cur JOIN tot q ON q.t = c.t),
size AS (SELECT t, cluster_id, count(*) AS n FROM clusters GROUP BY ALL),
dens AS (SELECT c.t, c.c_prev, c.c_cur, c.links, c.links / (p.n * q.n) AS density FROM cell c JOIN size p ON p.t = c.t - 1 AND p.cluster_id = c.c_prev JOIN size q ON q.t = c.t AND q.cluster_id = c.c_cur)"""
ALPHA, EPS = 0.8, 0.4


def run(select: str, base: str = "clusters") -> str:
    """A full statement over one of the standard chains of CTEs."""
    chain = {
        "cells": CELLS,
        "edges": EDGES,
        "parts": PARTS,
        "sim": SIM,
        "sim_parts": SIM_PARTS,
        "smooth": smooth(ALPHA, EPS),
        "clusters": smooth(ALPHA, EPS) + CLUSTERS2.format(eps=EPS),
        "clusters3": smooth(ALPHA, EPS) + CLUSTERS3.format(eps=EPS),
        "links": smooth(ALPHA, EPS) + CLUSTERS2.format(eps=EPS) + LINKS,
    }[base]
    return f"WITH RECURSIVE {chain}\n{select}"
