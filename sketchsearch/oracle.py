"""DuckDB SQL for the workloads, put together from named common table expressions."""

from __future__ import annotations

import re

from . import sketches
from .functions import metamodel
from .schema import SETTINGS


def _value(x) -> str:
    if x is None:
        return "NULL"
    return str(x).upper() if isinstance(x, bool) else str(x) if isinstance(x, (int, float)) else "'" + x.replace("'", "''") + "'"


def values(rows: list[tuple], columns: str) -> str:
    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(_value, r)) + ')' for r in rows)}) AS t({columns})"


def edit(a: str, b: str, norm: str = "max") -> str:
    """Normalised edit distance of ASCII strings."""
    lev, total = f"levenshtein({a}, {b})::DOUBLE", f"(length({a}) + length({b}))::DOUBLE"
    base = {"max": f"greatest(length({a}), length({b}))", "sum": total, "metric": f"(({total} + {lev}) / 2)"}
    if norm == "raw":
        return lev
    return f"CASE WHEN {a} IS NULL OR {b} IS NULL THEN NULL WHEN {total} = 0 THEN 0.0::DOUBLE ELSE {lev} / {base[norm]} END"


def _passes(radius: tuple, mode: str) -> str:
    parts = []
    for a, r in zip(("name", "type", "data"), radius, strict=True):
        ok = f"coalesce(d_{a} <= {r}, false)"
        parts.append(f"(q_{a} IS NULL OR {ok})" if mode == "all" else ok)
    return (" AND " if mode == "all" else " OR ").join(parts)


def _least(radius: tuple) -> str:
    return "coalesce(least(" + ", ".join(f"CASE WHEN d_{a} <= {r} THEN d_{a} END" for a, r in zip(("name", "type", "data"), radius, strict=True)) + "), 0.0::DOUBLE)"


TABLES = {
    "cust": "SELECT 'C' || c_custkey AS project_id, c_custkey, c_name, c_nationkey, c_mktsegment FROM customer",
    "ords": "SELECT o_orderkey, o_custkey, o_orderstatus, o_orderdate, o_orderpriority, 'O' || o_orderkey AS order_id, project_id FROM orders JOIN @cust ON o_custkey = c_custkey",
    "lines": """SELECT o_custkey, project_id, order_id, p_name, p_type, split_part(p_name, ' ', 2) AS noun, r_name AS s_region,
        'L' || md5(concat_ws('|', l_orderkey, l_partkey, l_suppkey, l_linenumber, strftime(l_shipdate, '%Y-%m-%d'))) AS line_id,
        'P' || o_custkey || ':' || l_partkey AS part_id, 'S' || o_custkey || ':' || l_suppkey AS supp_id
      FROM lineitem JOIN @ords ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey
        JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey""",
    "vertices": """SELECT project_id, NULL::VARCHAR AS segment_id, project_id AS vertex_id, c_mktsegment AS name, 'Account' AS type, r_name AS data
        FROM @cust JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey
      UNION ALL SELECT project_id, order_id, order_id, o_orderpriority, 'Purchase', o_orderstatus FROM @ords
      UNION ALL SELECT project_id, order_id, line_id, p_name, p_type, noun FROM @lines
      UNION ALL SELECT DISTINCT project_id, NULL, part_id, p_name, 'Product', noun FROM @lines
      UNION ALL SELECT DISTINCT project_id, NULL, supp_id, s_region, 'Vendor', NULL FROM @lines""",
    "edges": """SELECT project_id, project_id AS src, order_id AS dst, 'contains' AS etype, false AS is_link FROM @ords
      UNION ALL SELECT project_id, order_id, line_id, 'contains', false FROM @lines
      UNION ALL SELECT project_id, line_id, part_id, 'uses', true FROM @lines
      UNION ALL SELECT project_id, line_id, supp_id, 'ships_from', true FROM @lines
      UNION ALL SELECT project_id, src, dst, 'next', true FROM (SELECT project_id, order_id AS src, lead(order_id) OVER (PARTITION BY project_id ORDER BY o_orderdate, o_orderkey) AS dst FROM @ords) WHERE dst IS NOT NULL""",
    "one_hop": "SELECT project_id, src AS vertex_id, dst AS nbr FROM @edges WHERE src <> dst UNION SELECT project_id, dst, src FROM @edges WHERE src <> dst",
    "neigh": """SELECT project_id, vertex_id, nbr, min(hops) AS hops FROM (SELECT project_id, vertex_id, nbr, 1 AS hops FROM @one_hop
      UNION ALL SELECT a.project_id, a.vertex_id, b.nbr, 2 FROM @one_hop a JOIN @one_hop b ON a.project_id = b.project_id AND a.nbr = b.vertex_id WHERE a.vertex_id <> b.nbr) GROUP BY ALL""",
    "q": values(sketches.VERTICES, "query_id, qv, q_name, q_type, q_data"),
    "qe": values(sketches.EDGES, "query_id, src_qv, dst_qv, q_etype, q_link"),
    "td": values([(a, b, d) for (a, b), d in metamodel.distances("commerce").items()], "type_a, type_b, d"),
    "pairs": f"""SELECT query_id, qv, q_name, q_type, q_data, name, type, data, td.d::DOUBLE AS d_type, {edit('q_name', 'name')} AS d_name, {edit('q_data', 'data')} AS d_data
      FROM (SELECT DISTINCT name, type, data FROM @vertices) t, @q LEFT JOIN @td ON q_type = type_a WHERE type = type_b""",
}

_CAND = """SELECT query_id, qv, project_id, segment_id, vertex_id, d_name, d_type, d_data, {least} AS dist
  FROM @pairs p JOIN @vertices v ON p.name IS NOT DISTINCT FROM v.name AND p.type = v.type AND p.data IS NOT DISTINCT FROM v.data WHERE {passes}"""
for _i, _r in enumerate(SETTINGS):
    for _m in ("any", "all"):
        TABLES[f"cand_{_m}{_i}"] = _CAND.format(least=_least(_r), passes=_passes(_r, _m))


def growth(update: str, cand: str = "cand_all1", where: str = "true") -> dict[str, str]:
    """Patterns of up to three slots, the rounds written out."""
    keep = update == "keep"
    anti1 = "" if keep else " WHERE NOT EXISTS (SELECT 1 FROM @e1 e WHERE e.query_id = p.query_id AND e.project_id = p.project_id AND e.s0 = p.s0)"
    anti2 = "" if keep else " WHERE NOT EXISTS (SELECT 1 FROM @e2 e WHERE e.query_id = p.query_id AND e.project_id = p.project_id AND e.s0 IS NOT DISTINCT FROM p.s0 AND e.s1 IS NOT DISTINCT FROM p.s1)"
    return {
        "c": f"SELECT query_id, project_id, qv, vertex_id, dist FROM @{cand} WHERE {where}",
        "e1": "SELECT DISTINCT a.query_id, a.project_id, a.vertex_id AS s0, b.vertex_id AS s1 FROM @c a JOIN @neigh n ON n.project_id = a.project_id AND n.vertex_id = a.vertex_id JOIN @c b ON b.query_id = a.query_id AND b.project_id = a.project_id AND b.vertex_id = n.nbr WHERE a.qv = 0 AND b.qv = 1",
        "p1": f"SELECT query_id, project_id, s0, s1 FROM @e1 UNION ALL SELECT query_id, project_id, s0, NULL FROM (SELECT query_id, project_id, vertex_id AS s0 FROM @c WHERE qv = 0) p{anti1} UNION ALL SELECT query_id, project_id, NULL, vertex_id FROM @c WHERE qv = 1",
        "p1s": "SELECT query_id, project_id, s0, s1, s0 AS slot FROM @p1 WHERE s0 IS NOT NULL UNION ALL SELECT query_id, project_id, s0, s1, s1 FROM @p1 WHERE s1 IS NOT NULL",
        "e2": "SELECT DISTINCT p.query_id, p.project_id, s0, s1, b.vertex_id AS s2 FROM @p1s p JOIN @neigh n ON n.project_id = p.project_id AND n.vertex_id = p.slot JOIN @c b ON b.query_id = p.query_id AND b.project_id = p.project_id AND b.vertex_id = n.nbr WHERE b.qv = 2 AND b.vertex_id IS DISTINCT FROM s0 AND b.vertex_id IS DISTINCT FROM s1",
        "pats": f"SELECT query_id, project_id, s0, s1, s2 FROM @e2 UNION ALL SELECT query_id, project_id, s0, s1, NULL FROM @p1 p{anti2} UNION ALL SELECT query_id, project_id, NULL, NULL, vertex_id FROM @c WHERE qv = 2",
        "keyed": "SELECT *, coalesce(s0, '-') || ',' || coalesce(s1, '-') || ',' || coalesce(s2, '-') AS pattern_key FROM @pats",
        "slots": "SELECT query_id, project_id, pattern_key, 0 AS pos, s0 AS v FROM @keyed WHERE s0 IS NOT NULL UNION ALL SELECT query_id, project_id, pattern_key, 1, s1 FROM @keyed WHERE s1 IS NOT NULL UNION ALL SELECT query_id, project_id, pattern_key, 2, s2 FROM @keyed WHERE s2 IS NOT NULL",
    }


def completion(rule: str) -> dict[str, str]:
    least = {"pairwise": "2", "all": "any_value(n_slots)", "suffix": "1", "none": "99"}[rule]
    return {
        "sized": "SELECT *, count(*) OVER (PARTITION BY query_id, project_id, pattern_key) AS n_slots FROM @slots",
        "added": f"SELECT s.query_id, s.project_id, s.pattern_key, n.nbr FROM @sized s JOIN @neigh n ON n.project_id = s.project_id AND n.vertex_id = s.v GROUP BY ALL HAVING count(DISTINCT s.v) >= {least}".replace("any_value(n_slots)", "min(n_slots)"),
        "extra": "SELECT a.* FROM @added a WHERE NOT EXISTS (SELECT 1 FROM @slots s WHERE s.query_id = a.query_id AND s.project_id = a.project_id AND s.pattern_key = a.pattern_key AND s.v = a.nbr)",
        "extras": "SELECT query_id, project_id, pattern_key, string_agg(nbr, ',' ORDER BY nbr) AS extra, count(*) AS vi FROM @extra GROUP BY ALL",
        "members": "SELECT query_id, project_id, pattern_key, v FROM @slots UNION ALL SELECT query_id, project_id, pattern_key, nbr FROM @extra",
    }


SCORING = {
    "induced": "SELECT a.query_id, a.project_id, a.pattern_key, e.src, e.dst, e.etype, e.is_link FROM (SELECT DISTINCT * FROM @edges) e JOIN @members a ON a.project_id = e.project_id AND a.v = e.src JOIN @members b ON b.query_id = a.query_id AND b.project_id = a.project_id AND b.pattern_key = a.pattern_key AND b.v = e.dst",
    "asked": """SELECT a.query_id, a.project_id, a.pattern_key, a.v AS src, b.v AS dst, qe.q_etype, qe.q_link, row_number() OVER (PARTITION BY a.query_id, a.project_id, a.pattern_key, a.v, b.v, qe.q_etype ORDER BY qe.src_qv, qe.dst_qv) AS no
        FROM (SELECT DISTINCT * FROM @qe) qe JOIN @slots a ON a.query_id = qe.query_id AND a.pos = qe.src_qv JOIN @slots b ON b.query_id = a.query_id AND b.project_id = a.project_id AND b.pattern_key = a.pattern_key AND b.pos = qe.dst_qv""",
    "offered": "SELECT i.*, row_number() OVER (PARTITION BY query_id, project_id, pattern_key, src, dst, etype) AS no FROM @induced i SEMI JOIN @asked USING (query_id, project_id, pattern_key, src, dst)",
    "same_type": "SELECT a.*, o.etype FROM @asked a JOIN @offered o ON o.query_id = a.query_id AND o.project_id = a.project_id AND o.pattern_key = a.pattern_key AND o.src = a.src AND o.dst = a.dst AND o.etype = a.q_etype AND o.no = a.no",
    "left_q": "SELECT *, row_number() OVER (PARTITION BY query_id, project_id, pattern_key, src, dst ORDER BY q_etype, no) AS turn FROM @asked ANTI JOIN @same_type USING (query_id, project_id, pattern_key, src, dst, q_etype, no) WHERE q_link",
    "left_p": "SELECT *, row_number() OVER (PARTITION BY query_id, project_id, pattern_key, src, dst ORDER BY etype, no) AS turn FROM @offered ANTI JOIN @same_type USING (query_id, project_id, pattern_key, src, dst, etype, no) WHERE is_link",
    "met": "SELECT query_id, project_id, pattern_key, q_etype, etype FROM @same_type UNION ALL SELECT q.query_id, q.project_id, q.pattern_key, q_etype, etype FROM @left_q q JOIN @left_p p USING (query_id, project_id, pattern_key, src, dst, turn)",
    "counts": """SELECT k.query_id, k.project_id, k.pattern_key, coalesce(x.extra, '') AS extra, n.vs, qs.nv - n.vs AS vd, coalesce(x.vi, 0) AS vi, coalesce(m.es, 0) AS es, coalesce(ql.ne, 0) - coalesce(m.es, 0) AS ed,
        coalesce(i.n, 0) - coalesce(m.es, 0) AS ei, n.cost + coalesce(m.cost, 0.0::DOUBLE) AS graded
      FROM @keyed k JOIN (SELECT query_id, count(*) AS nv FROM @q GROUP BY ALL) qs USING (query_id) LEFT JOIN (SELECT query_id, count(*) AS ne FROM @qe GROUP BY ALL) ql USING (query_id)
        JOIN (SELECT s.query_id, s.project_id, s.pattern_key, count(*) AS vs, sum(c.dist) AS cost FROM @slots s JOIN @c c ON c.query_id = s.query_id AND c.project_id = s.project_id AND c.qv = s.pos AND c.vertex_id = s.v GROUP BY ALL) n USING (query_id, project_id, pattern_key)
        LEFT JOIN @extras x USING (query_id, project_id, pattern_key)
        LEFT JOIN (SELECT query_id, project_id, pattern_key, count(*) AS n FROM @induced GROUP BY ALL) i USING (query_id, project_id, pattern_key)
        LEFT JOIN (SELECT query_id, project_id, pattern_key, count(*) AS es, sum(CASE WHEN etype = q_etype THEN 0.0::DOUBLE ELSE 0.5::DOUBLE END) AS cost FROM @met GROUP BY ALL) m USING (query_id, project_id, pattern_key)""",
    "vsets": "SELECT query_id, project_id, pattern_key, string_agg(v, ',' ORDER BY v) AS vset FROM @members GROUP BY ALL",
}

GED = {"graded": "graded + vd + vi + ed + ei", "count": "(vs + es + vd + vi + ed + ei)::DOUBLE", "structural": "(vd + vi + ed + ei)::DOUBLE"}


def ranking(profile: str = "graded", k: int = 150) -> dict[str, str]:
    return {
        "scored": f"SELECT *, {GED[profile]} AS ged FROM @counts",
        "single": "SELECT s.* FROM @scored s JOIN @vsets USING (query_id, project_id, pattern_key) QUALIFY row_number() OVER (PARTITION BY query_id, project_id, vset ORDER BY round(ged, 9), pattern_key) = 1",
        "ranked": f"SELECT *, row_number() OVER (PARTITION BY query_id ORDER BY round(ged, 9), project_id, pattern_key) AS rank FROM @single QUALIFY rank <= {k}",
    }


JUDGING = {
    "q_names": "SELECT DISTINCT query_id, q_name FROM @q WHERE q_name IS NOT NULL",
    "seg_names": "SELECT DISTINCT segment_id, name FROM @vertices WHERE segment_id IS NOT NULL AND name IS NOT NULL",
    "near_names": f"SELECT query_id, segment_id, q_name, min({edit('q_name', 'name')}) AS d FROM @q_names, @seg_names GROUP BY ALL",
    "triples": "SELECT DISTINCT a.segment_id, a.type AS src_type, e.etype, b.type AS dst_type FROM @edges e JOIN @vertices a ON a.project_id = e.project_id AND a.vertex_id = e.src JOIN @vertices b ON b.project_id = e.project_id AND b.vertex_id = e.dst WHERE a.segment_id IS NOT NULL",
    "wanted": "SELECT DISTINCT e.query_id, a.q_type AS src_type, e.q_etype AS etype, b.q_type AS dst_type FROM @qe e JOIN @q a ON a.query_id = e.query_id AND a.qv = e.src_qv JOIN @q b ON b.query_id = e.query_id AND b.qv = e.dst_qv",
    "met_triples": "SELECT query_id, segment_id, count(*) AS met FROM @triples JOIN @wanted USING (src_type, etype, dst_type) GROUP BY ALL",
    "judged": """SELECT query_id, segment_id, judge, CASE WHEN textual AND structural THEN 3 WHEN textual OR structural THEN 1 ELSE 0 END AS score FROM (
        SELECT g.query_id, g.segment_id, j.judge, coalesce(2 * (SELECT count(*) FROM @near_names n WHERE n.query_id = g.query_id AND n.segment_id = g.segment_id AND n.d <= j.t) >= nn.n, false)
            AND (SELECT count(*) FROM @near_names n WHERE n.query_id = g.query_id AND n.segment_id = g.segment_id AND n.d <= j.t) > 0 AS textual,
          coalesce(m.met >= w.n * j.share, false) AS structural
        FROM (SELECT DISTINCT s.segment_id, q.query_id FROM @vertices s, @q q WHERE s.segment_id IS NOT NULL) g
          CROSS JOIN (VALUES (1, 0.2, 0.4), (2, 0.4, 0.5), (3, 0.5, 0.75)) AS j(judge, t, share)
          LEFT JOIN (SELECT query_id, count(*) AS n FROM @q_names GROUP BY ALL) nn USING (query_id) LEFT JOIN (SELECT query_id, count(*) AS n FROM @wanted GROUP BY ALL) w USING (query_id)
          LEFT JOIN @met_triples m USING (query_id, segment_id))""",
    "merged": "SELECT query_id, segment_id, round(avg(score))::BIGINT AS relevance FROM @judged GROUP BY ALL",
    "flagged": """SELECT r.query_id, r.rank, r.project_id, r.pattern_key, coalesce(x.relevance, 0.0::DOUBLE) AS relevance, coalesce(x.relevance, 0) > 0 AS relevant FROM @ranked r LEFT JOIN (
        SELECT query_id, project_id, pattern_key, avg(relevance) AS relevance FROM (SELECT DISTINCT m.query_id, m.project_id, m.pattern_key, v.segment_id FROM @members m JOIN @ranked USING (query_id, project_id, pattern_key)
          JOIN @vertices v ON v.project_id = m.project_id AND v.vertex_id = m.v WHERE v.segment_id IS NOT NULL) JOIN @merged USING (query_id, segment_id) GROUP BY ALL) x USING (query_id, project_id, pattern_key)""",
    "curve_returned": "SELECT query_id, rank, relevant, hits / rank AS precision, hits AS found, total FROM (SELECT *, (sum(relevant::INT) OVER (PARTITION BY query_id ORDER BY rank))::BIGINT AS hits, (sum(relevant::INT) OVER (PARTITION BY query_id))::BIGINT AS total FROM @flagged)",
    "covered": "SELECT query_id, rank, count(*) AS fresh FROM (SELECT r.query_id, v.segment_id, min(r.rank) AS rank FROM @ranked r JOIN @members m USING (query_id, project_id, pattern_key) JOIN @vertices v ON v.project_id = m.project_id AND v.vertex_id = m.v JOIN @merged g ON g.query_id = r.query_id AND g.segment_id = v.segment_id WHERE g.relevance > 0 GROUP BY ALL) GROUP BY ALL",
    "curve": "SELECT f.query_id, f.rank, f.relevant, (sum(f.relevant::INT) OVER w) / f.rank AS precision, (sum(coalesce(c.fresh, 0)) OVER w)::BIGINT AS found, coalesce(t.total, 0) AS total FROM @flagged f LEFT JOIN @covered c USING (query_id, rank) LEFT JOIN (SELECT query_id, count(*) AS total FROM @merged WHERE relevance > 0 GROUP BY ALL) t USING (query_id) WINDOW w AS (PARTITION BY f.query_id ORDER BY f.rank)",
    "each": "SELECT q.query_id, l.level, coalesce(max(CASE WHEN c.found * 10 >= l.level * c.total THEN c.precision END), 0.0::DOUBLE) AS precision FROM (SELECT DISTINCT query_id FROM @q) q CROSS JOIN (SELECT unnest(range(11)) AS level) l LEFT JOIN (SELECT * FROM @curve WHERE total > 0) c USING (query_id) GROUP BY ALL",
    "each_strict": "SELECT q.query_id, l.level, coalesce(max(CASE WHEN c.found * 10 > l.level * c.total THEN c.precision END), 0.0::DOUBLE) AS precision FROM (SELECT DISTINCT query_id FROM @q) q CROSS JOIN (SELECT unnest(range(11)) AS level) l LEFT JOIN (SELECT * FROM @curve WHERE total > 0) c USING (query_id) GROUP BY ALL",
}


def sql(final: str, *more: dict[str, str], recursive: bool = False) -> str:
    """A statement with the common table expressions it needs, in order; @name in a text means the table of that name."""
    tables = {**TABLES, **{k: v for m in more for k, v in m.items()}}
    done: dict[str, str] = {}

    def need(text: str) -> str:
        for name in re.findall(r"@(\w+)", text):
            if name not in done:
                done[name] = need(tables[name])  # set after what it needs, which keeps the order
        return re.sub(r"@(\w+)", r"\1", text)

    body = need(final)
    if not done:
        return body
    ctes = ",\n".join(f"{n} AS MATERIALIZED ({t})" for n, t in done.items())
    return f"WITH {'RECURSIVE ' if recursive else ''}{ctes}\n{body}"
