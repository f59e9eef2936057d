"""Derived inputs on the given tables, as SQL that Spark and DuckDB read alike.

``{name}`` in a text stands for another fixture or a base table.  ``frame`` gives the DataFrame of a fixture, ``text``
its SQL for an oracle.  All columns are integers or strings, so both engines agree on every value.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

BASE = ("region", "nation", "customer", "supplier", "part", "orders", "lineitem", "events", "documents", "embeddings", "pages", "benchmark", "labels", "conversations")


def fl(x: str) -> str:
    return f"CAST(FLOOR({x}) AS BIGINT)"


GRID = "(SELECT count(*) AS n, CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM {customer} c0)"

SQL = {
    "road_vertex": f"""
        SELECT vid, gx, gy, 100 * gx + a % 41 - 20 AS px, 100 * gy + {fl('a / 41')} % 41 - 20 AS py, a, seg, nat
        FROM (SELECT c_custkey AS vid, c_custkey % w AS gx, {fl('c_custkey / w')} AS gy, {fl('round(c_acctbal * 100)')} + 100000 AS a,
                c_mktsegment AS seg, CAST(c_nationkey AS BIGINT) AS nat
              FROM {{customer}} c CROSS JOIN {GRID} g) x""",
    "road_edge": f"""
        SELECT u, v, len, tm, toll, height_dm, weight_t, slope, CASE WHEN hw THEN 60 ELSE 0 END AS minspeed, cap,
            (CASE WHEN seg = 'BUILDING' THEN 0 ELSE 1 END) + (CASE WHEN nat % 8 = 0 THEN 0 ELSE 2 END)
                + (CASE WHEN toll = 0 THEN 4 ELSE 0 END) + (CASE WHEN hw THEN 0 ELSE 8 END) AS access,
            tm * 1000000000 + (7919 * u + 104729 * v + 31 * u * v + 17 * ((u * u) % 9973)) % 99991 AS wt
        FROM (SELECT *, CAST(ceil(CAST(len AS DOUBLE) * 60 / (30 + 10 * ((au + 3 * av) % 10))) AS BIGINT) AS tm
              FROM (SELECT u.vid AS u, v.vid AS v, u.a AS au, v.a AS av, u.seg, u.nat,
                        CAST(ceil(sqrt(CAST((u.px - v.px) * (u.px - v.px) + (u.py - v.py) * (u.py - v.py) AS DOUBLE))) AS BIGINT) + (u.a + v.a) % 50 AS len,
                        CASE WHEN (u.a + v.a) % 5 = 0 THEN 1 + (u.a + 2 * v.a) % 20 ELSE 0 END AS toll,
                        30 + (u.a + v.a) % 20 AS height_dm, 5 + (u.a + v.a) % 40 AS weight_t, abs(u.a - v.a) % 15 AS slope,
                        10 + (u.a + v.a) % 90 AS cap, (u.gx = v.gx AND u.gx % 10 = 0) OR (u.gy = v.gy AND u.gy % 10 = 0) AS hw
                    FROM (SELECT r.*, gx + dx AS tx, gy + dy AS ty FROM {{road_vertex}} r CROSS JOIN (VALUES (1, 0), (-1, 0), (0, 1), (0, -1)) AS s(dx, dy)) u
                    JOIN {{road_vertex}} v ON v.gx = u.tx AND v.gy = u.ty) e) t""",
    "poi": f"""
        SELECT oid, px, py, least(n - 1, least(w - 1, {fl('(py + 50) / 100')}) * w + least(w - 1, {fl('(px + 50) / 100')})) AS vid, noun, adj, ptype, brand
        FROM (SELECT p_partkey AS oid, n, w, 2 * w * CAST(p_size AS BIGINT) AS px, {fl('(round(p_retailprice * 10) - 9000) * w / 10')} AS py,
                split_part(p_name, ' ', 2) AS noun, split_part(p_name, ' ', 1) AS adj, lower(p_type) AS ptype, lower(p_brand) AS brand
              FROM {{part}} p CROSS JOIN {GRID} g) x""",
    "site": f"""
        SELECT s_suppkey AS sid, concat('10.0.', CAST({fl('s_suppkey / 250')} AS STRING), '.', CAST(s_suppkey % 250 AS STRING)) AS ip, 8000 + s_suppkey AS port,
            CAST(s_nationkey AS BIGINT) * 4 * w AS px, {fl('(round(s_acctbal * 100) + 100000) * w / 11000')} AS py
        FROM {{supplier}} s CROSS JOIN {GRID} g""",
    "od": f"""
        SELECT o_custkey AS o, (l_suppkey * {fl('n / m')} + 7) % n AS d, CAST(year(o_orderdate) * 100 + month(o_orderdate) AS BIGINT) AS ym, CAST(l_quantity AS BIGINT) AS q
        FROM {{lineitem}} l JOIN {{orders}} o ON l_orderkey = o_orderkey CROSS JOIN {GRID} g CROSS JOIN (SELECT count(*) AS m FROM {{supplier}} s0) h""",
    "nouns": "SELECT noun, row_number() OVER (ORDER BY noun) - 1 AS i FROM (SELECT DISTINCT noun FROM {poi} p) x",
    "adjs": "SELECT adj, row_number() OVER (ORDER BY adj) - 1 AS i FROM (SELECT DISTINCT adj FROM {poi} p) x",
    "ptypes": "SELECT ptype, row_number() OVER (ORDER BY ptype) - 1 AS i FROM (SELECT DISTINCT ptype FROM {poi} p) x",
    "brands": "SELECT brand, row_number() OVER (ORDER BY brand) - 1 AS i FROM (SELECT DISTINCT brand FROM {poi} p) x",
    "query_point": f"""
        SELECT r.vid AS qid, r.vid, r.px, r.py, noun, adj FROM {{road_vertex}} r
        JOIN {{nouns}} n ON n.i = r.vid % 8 JOIN {{adjs}} a ON a.i = {fl('r.vid / 8')} % 8""",
    "poi_kw": """
        SELECT oid, px, py, noun AS kw FROM {poi} a UNION ALL SELECT oid, px, py, adj AS kw FROM {poi} b
        UNION ALL SELECT oid, px, py, ptype AS kw FROM {poi} c UNION ALL SELECT oid, px, py, brand AS kw FROM {poi} d""",
    # query words by place: noun, adjective, type, brand, a second noun
    "group_word": """
        SELECT qid, px, py, 0 AS pos, noun AS kw FROM {query_point} a UNION ALL SELECT qid, px, py, 1 AS pos, adj AS kw FROM {query_point} b
        UNION ALL SELECT qid, px, py, 2 AS pos, ptype AS kw FROM {query_point} c JOIN {ptypes} t ON t.i = qid % 6
        UNION ALL SELECT qid, px, py, 3 AS pos, brand AS kw FROM {query_point} d JOIN {brands} t ON t.i = qid % 25
        UNION ALL SELECT qid, px, py, 4 AS pos, n.noun AS kw FROM {query_point} e JOIN {nouns} n ON n.i = (qid + 3) % 8""",
    "trade_edge": """
        SELECT CAST(c_nationkey AS BIGINT) AS u, CAST(s_nationkey AS BIGINT) AS v, count(*) AS trips, CAST(sum(l_quantity) AS BIGINT) AS load
        FROM {lineitem} l JOIN {orders} o ON l_orderkey = o_orderkey JOIN {customer} c ON o_custkey = c_custkey JOIN {supplier} s ON l_suppkey = s_suppkey
        WHERE l_returnflag = 'R' AND l_linestatus = 'F' GROUP BY c_nationkey, s_nationkey""",
    "moving": """
        SELECT event_id, user_id, ts, seq, (10 * user_id + CAST(k AS BIGINT)) % n AS vid
        FROM (SELECT event_id, user_id, ts, row_number() OVER (PARTITION BY user_id ORDER BY ts, event_id) AS seq, regexp_extract(props, '([0-9]+)', 1) AS k FROM {events} e) x
        CROSS JOIN (SELECT count(*) AS n FROM {customer} c0) g""",
    # vehicles: weights of length, time, toll; height, weight, climb, speed and needed access bits
    "profile": """
        SELECT * FROM (VALUES (0, 'AUTOMOBILE', 1, 0, 0, 30, 5, 14, 200, 0), (1, 'BUILDING', 0, 1, 5, 40, 20, 10, 80, 1),
            (2, 'FURNITURE', 1, 1, 2, 38, 15, 11, 90, 1), (3, 'HOUSEHOLD', 0, 1, 0, 32, 8, 13, 55, 8), (4, 'MACHINERY', 1, 2, 1, 42, 30, 8, 60, 3))
            AS p(pid, seg, w_len, w_tm, w_toll, height, weight, climb, vmax, need)""",
}


def needs(name: str) -> list[str]:
    return sorted(set(re.findall(r"\{(\w+)\}", SQL[name])))


def text(name: str) -> str:
    """The SQL of a fixture over the base tables, in brackets; DuckDB's word for a string type is the same here."""
    if name in BASE:
        return name
    return f"({SQL[name].format(**{d: text(d) for d in needs(name)})})"


def fill(sql: str) -> str:
    """An oracle text with its ``{fixture}`` places filled."""
    return sql.format(**{d: text(d) for d in set(re.findall(r"\{(\w+)\}", sql))})


def base(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def frame(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    if name in BASE:
        return base(spark, sf_dir, name)
    return spark.sql(SQL[name], **{d: frame(spark, sf_dir, d) for d in needs(name)})
