"""DuckDB SQL of pair groups and patterns, by another route than the engine's: pair groups
by a self-join of offsets and an anti-join of contained sets, growth by one common table
expression per level. Sets are bigints, or bit strings of ``bits`` bits where a collection
has more than 62 streams."""

from __future__ import annotations

from ..config import ClusterParams


def offsets_sql(p: ClusterParams) -> str:
    raw, off = "b.v - a.v", f"CASE WHEN abs(b.v - a.v) > {p.gamma} THEN b.v - a.v ELSE 0 END"
    basis = "0" if "direction" not in p.constraints else f"sign({raw if p.direction_basis == 'raw' else off})"
    return f"SELECT a.grp, a.tpos AS t1, b.tpos AS t2, a.sid, CAST({raw} AS BIGINT) AS raw, CAST({off} AS BIGINT) AS off, CAST({basis} AS INTEGER) AS sgn FROM cells a JOIN cells b ON a.grp = b.grp AND a.sid = b.sid AND b.tpos BETWEEN a.tpos + 1 AND a.tpos + {p.w - 1}"


def _bit(sid: str, bits: int) -> str:
    return f"set_bit(bitstring('0', {bits}), {sid}, 1)" if bits else f"1::BIGINT << {sid}"


def groups_sql(p: ClusterParams, bits: int = 0) -> str:
    near = f" AND y.off BETWEEN x.off AND x.off + {p.delta}" if "difference" in p.constraints else ""
    return f"SELECT DISTINCT grp, t1, t2, mask FROM (SELECT x.grp, x.t1, x.t2, x.sid, bit_or({_bit('y.sid', bits)}) AS mask FROM offs x JOIN offs y ON x.grp = y.grp AND x.t1 = y.t1 AND x.t2 = y.t2 AND x.sgn = y.sgn{near} GROUP BY 1, 2, 3, 4) WHERE bit_count(mask) >= {p.least}"


def _undominated(raw: str, keys: str) -> str:
    same = " AND ".join(f"q.{k} = r.{k}" for k in keys.split(", "))
    return f"SELECT * FROM {raw} r WHERE NOT EXISTS (SELECT 1 FROM {raw} q WHERE {same} AND q.mask <> r.mask AND (q.mask & r.mask) = r.mask)"


def common_tables(cells: str, p: ClusterParams, levels: bool = True, bits: int = 0) -> str:
    """WITH clause that defines cells, offs, pg and, with ``levels``, patterns."""
    parts = [f"cells AS MATERIALIZED ({cells})", f"offs AS MATERIALIZED ({offsets_sql(p)})", f"pg0 AS MATERIALIZED ({groups_sql(p, bits)})", f"pg AS MATERIALIZED ({_undominated('pg0', 'grp, t1, t2')})"]
    if levels:
        parts.append(f"l2 AS MATERIALIZED (SELECT grp, [t1, t2] AS tkey, mask FROM pg WHERE t2 - t1 - 1 <= {p.budget})")
        for k in range(2, p.w):
            raw = (
                f"SELECT DISTINCT b.grp, list_append(b.tkey, a.tkey[{k}]) AS tkey, (a.mask & b.mask & g.mask) AS mask FROM l{k} b JOIN l{k} a ON a.grp = b.grp AND a.tkey[1:{k - 1}] = b.tkey[2:{k}] "
                f"JOIN pg g ON g.grp = b.grp AND g.t1 = b.tkey[1] AND g.t2 = a.tkey[{k}] WHERE a.tkey[{k}] - b.tkey[1] <= {p.w - 1} AND a.tkey[{k}] - b.tkey[1] - {k} <= {p.budget} AND bit_count(a.mask & b.mask & g.mask) >= {p.least}"
            )
            parts += [f"r{k + 1} AS MATERIALIZED ({raw})", f"l{k + 1} AS MATERIALIZED ({f'SELECT * FROM r{k + 1}' if p.keep_dominated else _undominated(f'r{k + 1}', 'grp, tkey')})"]
        parts.append("patterns AS MATERIALIZED (SELECT grp, tkey, tkey[1] AS first, tkey[2] AS second, tkey[len(tkey)] AS last, len(tkey) AS k, mask FROM (" + " UNION ALL ".join(f"SELECT * FROM l{k}" for k in range(2, p.w + 1)) + "))")
        parts.append(f"sig AS MATERIALIZED (SELECT * FROM patterns WHERE k >= {p.nc} AND bit_count(mask) >= {p.nr})")
        parts.append("span AS (SELECT grp, min(tpos) AS a, max(tpos) AS z FROM cells GROUP BY 1)")
    return "WITH " + ", ".join(parts) + " "


TIMES = "array_to_string(tkey, ',') AS times"
STREAMS = "array_to_string(list_filter(range(0, 62), lambda i: ((mask >> i) & 1) = 1), ',') AS streams"
CLUSTER = f"grp, {TIMES}, {STREAMS}, CAST(len(tkey) AS BIGINT) AS n_times, CAST(bit_count(mask) AS BIGINT) AS n_streams"


def streams_text(bits: int = 0) -> str:
    return f"array_to_string(list_filter(range(0, {bits}), lambda i: get_bit(mask, CAST(i AS INTEGER)) = 1), ',') AS streams" if bits else STREAMS


def clusters_sql(cells: str, p: ClusterParams, bits: int = 0) -> str:
    return common_tables(cells, p, True, bits) + f"SELECT {CLUSTER.replace(STREAMS, streams_text(bits))} FROM sig"


def patterns_sql(cells: str, p: ClusterParams) -> str:
    return common_tables(cells, p) + f"SELECT {CLUSTER} FROM patterns"


def assigned_sql(cells: str, p: ClusterParams) -> str:
    return common_tables(cells, p) + f"SELECT {CLUSTER}, CAST(e AS INTEGER) AS window_end FROM (SELECT s.*, unnest(range(greatest(s.last, span.a + {p.w - 1}), least(s.first + {p.w - 1}, span.z) + 1)) AS e FROM sig s JOIN span ON s.grp = span.grp)"


def store_sql(cells: str, p: ClusterParams, tail: str) -> str:
    high = f"least(s.first + {p.w - 1}, span.z, s.k + s.first + {p.w - 1 - p.nc})"
    return common_tables(cells, p) + f", stored AS (SELECT s.*, CAST(unnest(range(s.last, {high} + 1)) AS INTEGER) AS window_end FROM patterns s JOIN span ON s.grp = span.grp) " + tail


def statuses_sql(cells: str, p: ClusterParams) -> str:
    until = f"greatest(s.last, least(s.first + {p.w}, span.z))"
    inside = f"s.first > window_end - {p.w} AND n_streams >= {p.nr}"
    said = f"CASE WHEN {inside} AND n_times >= {p.nc} THEN 'significant' WHEN {inside} AND n_times + s.first + {p.w - 1} - window_end >= {p.nc} THEN 'potential' ELSE 'dead' END"
    return common_tables(cells, p) + f"SELECT {CLUSTER}, window_end, {said} AS status FROM (SELECT s.*, CAST(len(s.tkey) AS BIGINT) AS n_times, bit_count(s.mask) AS n_streams, CAST(unnest(range(s.last, {until} + 1)) AS INTEGER) AS window_end FROM patterns s JOIN span ON s.grp = span.grp) s"


def levels_sql(cells: str, p: ClusterParams) -> str:
    """Patterns by number of positions."""
    return common_tables(cells, p) + "SELECT CAST(k AS BIGINT) AS level, count(*) AS n FROM patterns GROUP BY 1"


def checked_sql(clusters: str, cells: str, p: ClusterParams) -> str:
    """Violations of clusters (grp, times, streams), recomputed pair by pair of streams."""
    basis = "raw" if p.direction_basis == "raw" else "off"
    off = f"CASE WHEN abs(raw) > {p.gamma} THEN raw WHEN raw IS NOT NULL THEN 0 END"
    return f"""
WITH cells AS MATERIALIZED ({cells}), ids AS MATERIALIZED (SELECT DISTINCT grp, times, streams FROM ({clusters})),
s AS (SELECT *, CAST(unnest(string_split(streams, ',')) AS INTEGER) AS sid FROM ids),
t AS (SELECT grp, times, streams, CAST(unnest(string_split(times, ',')) AS INTEGER) AS t FROM ids),
pairs AS (SELECT a.grp, a.times, a.streams, a.t AS t1, b.t AS t2 FROM t a JOIN t b ON a.grp = b.grp AND a.times = b.times AND a.streams = b.streams AND a.t < b.t),
moved AS MATERIALIZED (SELECT q.*, s.sid, y.v - x.v AS raw FROM pairs q JOIN s ON q.grp = s.grp AND q.times = s.times AND q.streams = s.streams
  LEFT JOIN cells x ON x.grp = q.grp AND x.sid = s.sid AND x.tpos = q.t1 LEFT JOIN cells y ON y.grp = q.grp AND y.sid = s.sid AND y.tpos = q.t2),
o AS MATERIALIZED (SELECT *, {off} AS off FROM moved),
bad AS (SELECT a.grp, a.times, a.streams, a.t1, a.t2, bool_or(sign(a.{basis}) <> sign(b.{basis})) AS direction, bool_or(abs(a.off - b.off) > {p.delta}) AS difference
  FROM o a JOIN o b ON a.grp = b.grp AND a.times = b.times AND a.streams = b.streams AND a.t1 = b.t1 AND a.t2 = b.t2 AND a.sid < b.sid GROUP BY 1, 2, 3, 4, 5),
gaps AS (SELECT grp, times, streams, count(*) - count(raw) AS n FROM moved GROUP BY 1, 2, 3)
SELECT b.grp, b.times, b.streams, count(*) AS n_pairs, any_value(g.n) AS n_missing, count(*) FILTER (direction) AS n_bad_direction, count(*) FILTER (difference) AS n_bad_difference
FROM bad b JOIN gaps g ON b.grp = g.grp AND b.times = g.times AND b.streams = g.streams GROUP BY 1, 2, 3"""
