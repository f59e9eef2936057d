"""Queries on collective keyword search."""

from __future__ import annotations

from pyspark.sql import functions as F

from netquery.operators import collective as co
from netquery.plans.network import ALL, net, sp
from netquery.plans.registry import query
from netquery.sources import fixtures
from netquery.sources.fixtures import fill, frame
from netquery.sources.shared import settled

KAPPA = 3
#: words of English documents as text objects; item words as their queries
fixtures.SQL["text_kw"] = """
    SELECT DISTINCT doc_id AS oid, (37 * doc_id) % (100 * w) AS px, n_chars % (100 * w) AS py, kw
    FROM (SELECT doc_id, n_chars, explode(regexp_extract_all(lower(text), '([a-z]{{5,}})', 1)) AS kw FROM {documents} d WHERE lang = 'en') x
    CROSS JOIN (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM {customer} c0) g"""
fixtures.SQL["text_query"] = """
    SELECT qid, px, py, pos, kw FROM (SELECT item_id AS qid, (41 * item_id) % (100 * w) AS px, (43 * item_id) % (100 * w) AS py,
        posexplode(slice(array_distinct(regexp_extract_all(lower(text), '([a-z]{{5,}})', 1)), 1, 3)) AS (pos, kw) FROM {benchmark} b
    CROSS JOIN (SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM {customer} c0) g) x"""
W0 = "(SELECT CAST(ceil(sqrt(count(*))) AS BIGINT) AS w FROM customer)"
TEXT_KW = f"""(SELECT DISTINCT doc_id AS oid, (37 * doc_id) % (100 * w) AS px, n_chars % (100 * w) AS py, unnest(regexp_extract_all(lower(text), '[a-z]{{5,}}')) AS kw FROM documents, {W0} WHERE lang = 'en')"""
TEXT_Q = f"""(SELECT qid, (41 * qid) % (100 * w) AS px, (43 * qid) % (100 * w) AS py, CAST(row_number() OVER (PARTITION BY qid ORDER BY i) - 1 AS INTEGER) AS pos, kw FROM
    (SELECT qid, kw, min(i) AS i FROM (SELECT item_id AS qid, unnest(regexp_extract_all(lower(text), '[a-z]{{5,}}')) AS kw, generate_subscripts(regexp_extract_all(lower(text), '[a-z]{{5,}}'), 1) AS i FROM benchmark) GROUP BY ALL) t, {W0}
    QUALIFY row_number() OVER (PARTITION BY qid ORDER BY i) <= 3)"""


def asked(spark, sf, k=KAPPA):
    return frame(spark, sf, "group_word").filter(F.col("pos") < k)


def objects(spark, sf):
    return frame(spark, sf, "poi_kw")


def _rounded(df):
    return df.select("qid", F.round("cost", 6).alias("cost"))


D = "(q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py)"


def base_sql(k=KAPPA, q="{group_word}", o="{poi_kw}") -> str:
    """CTEs q, o, cand(qid, oid, px, py, mask, d2), near(qid, kw, oid, px, py, d2)."""
    return f"""q AS (SELECT * FROM {q} q0 WHERE pos < {k}), o AS (SELECT DISTINCT kw, oid, px, py FROM {o} o0),
    cand AS (SELECT qid, oid, o.px, o.py, CAST(sum(1 << CAST(pos AS INTEGER)) AS BIGINT) AS mask, {D} AS d2 FROM q JOIN o ON q.kw = o.kw GROUP BY ALL),
    lost AS (SELECT DISTINCT qid FROM q WHERE kw NOT IN (SELECT kw FROM o)),
    near AS (SELECT qid, q.kw, oid, o.px, o.py, {D} AS d2 FROM q JOIN o ON q.kw = o.kw WHERE qid NOT IN (SELECT qid FROM lost) QUALIFY row_number() OVER (PARTITION BY qid, q.kw ORDER BY {D}, oid) = 1)"""


def span_sql(a: str, groups: str = "near") -> str:
    return f"""SELECT x.qid, {a} * sqrt(CAST(max(x.d2) AS DOUBLE)) + (1 - {a}) * sqrt(CAST(max((x.px - y.px) * (x.px - y.px) + (x.py - y.py) * (x.py - y.py)) AS DOUBLE)) AS cost
    FROM {groups} x JOIN {groups} y ON x.qid = y.qid GROUP BY x.qid"""


def exact_sum_sql(base: str) -> str:
    """Covers of at most three masks: the nearest object of each mask, self-joined."""
    return f"""WITH {base}, m AS (SELECT qid, mask, min(d2) AS d2 FROM cand GROUP BY qid, mask), f AS (SELECT qid, CAST(sum(1 << CAST(pos AS INTEGER)) AS BIGINT) AS whole FROM q GROUP BY qid),
    e AS (SELECT qid, mask, sqrt(CAST(d2 AS DOUBLE)) AS d FROM m UNION ALL SELECT qid, 0, 0.0 FROM f)
    SELECT f.qid, round(min(x.d + y.d + z.d), 6) AS cost FROM f JOIN e x ON x.qid = f.qid JOIN e y ON y.qid = f.qid JOIN e z ON z.qid = f.qid
    WHERE (x.mask | y.mask | z.mask) = whole AND x.mask <= y.mask AND y.mask <= z.mask GROUP BY f.qid"""


ANCHOR_SQL = """far AS (SELECT qid, arg_max(kw, (d2, kw)) AS kw FROM near GROUP BY qid),
anch AS (SELECT f.qid, o.oid, o.px, o.py FROM far f JOIN o ON o.kw = f.kw),
nn AS (SELECT a.oid, w.kw, o.px, o.py FROM (SELECT DISTINCT oid, px, py FROM anch) a CROSS JOIN (SELECT DISTINCT kw FROM q) w JOIN o ON o.kw = w.kw
    QUALIFY row_number() OVER (PARTITION BY a.oid, w.kw ORDER BY (a.px - o.px) * (a.px - o.px) + (a.py - o.py) * (a.py - o.py), o.oid) = 1),
grp AS (SELECT a.qid, a.oid AS anchor, nn.px, nn.py FROM anch a JOIN far f ON f.qid = a.qid JOIN q ON q.qid = a.qid AND q.kw <> f.kw JOIN nn ON nn.oid = a.oid AND nn.kw = q.kw
    UNION ALL SELECT qid, oid, px, py FROM anch),
spot AS (SELECT DISTINCT qid, px, py FROM q),
gd AS (SELECT g.*, (g.px - s.px) * (g.px - s.px) + (g.py - s.py) * (g.py - s.py) AS d2 FROM grp g JOIN spot s ON s.qid = g.qid),
ac AS (SELECT x.qid, x.anchor, 0.5 * sqrt(CAST(max(x.d2) AS DOUBLE)) + 0.5 * sqrt(CAST(max((x.px - y.px) * (x.px - y.px) + (x.py - y.py) * (x.py - y.py)) AS DOUBLE)) AS cost FROM gd x JOIN gd y ON x.qid = y.qid AND x.anchor = y.anchor GROUP BY ALL)"""


@query("e01_single_object", fill(f"WITH {base_sql(2)} SELECT qid, CAST(row_number() OVER (PARTITION BY qid ORDER BY d2, oid) AS INTEGER) AS rank, oid, d2 FROM cand WHERE mask = 3 QUALIFY rank <= 3"))
def e01(spark, sf):
    return co.single_object(asked(spark, sf, 2), objects(spark, sf), 3)


@query("e02_inverted", fill("SELECT DISTINCT kw, oid FROM {poi_kw} o"))
def e02(spark, sf):
    return co.inverted(objects(spark, sf)).select("kw", "oid")


@query("e03_cover_masks", fill(f"WITH {base_sql()} SELECT qid, mask, count(*) AS n, min(d2) AS d2 FROM cand GROUP BY qid, mask"))
def e03(spark, sf):
    return co.candidates(asked(spark, sf), objects(spark, sf)).groupBy("qid", "mask").agg(F.count("*").alias("n"), F.min("d2").alias("d2"))


@query("e04_cost_sum", fill(f"WITH {base_sql()} SELECT qid, count(*) AS size, round(sum(sqrt(CAST(d2 AS DOUBLE))), 6) AS cost FROM (SELECT DISTINCT qid, oid, d2 FROM near) g GROUP BY qid"))
def e04(spark, sf):
    return co.cost_sum(co.nearest_per_word(asked(spark, sf), objects(spark, sf))).withColumn("cost", F.round("cost", 6))


@query("e05_cost_span", fill(f"WITH {base_sql()} SELECT qid, round(cost, 6) AS cost FROM ({span_sql('0.25')}) s"))
def e05(spark, sf):
    return _rounded(co.cost_span(co.nearest_per_word(asked(spark, sf), objects(spark, sf)), 0.25))


@query("e06_exact_sum", fill(exact_sum_sql(base_sql())))
def e06(spark, sf):
    return _rounded(co.exact_sum(asked(spark, sf), objects(spark, sf)))


GREEDY = fill(f"""WITH {base_sql()}, m AS (SELECT qid, mask, min(d2) AS d2, arg_min(oid, (d2, oid)) AS oid FROM cand GROUP BY qid, mask), f AS (SELECT qid, CAST(sum(1 << CAST(pos AS INTEGER)) AS BIGINT) AS whole FROM q GROUP BY qid),
g0 AS (SELECT qid, whole, CAST(0 AS BIGINT) AS have, CAST(0 AS DOUBLE) AS cost FROM f)""") + "".join(f""",
s{i} AS (SELECT g.qid, whole, have | mask AS have, cost + sqrt(CAST(d2 AS DOUBLE)) AS cost FROM g{i} g JOIN m ON m.qid = g.qid WHERE have <> whole AND (mask & ~have) <> 0
    QUALIFY row_number() OVER (PARTITION BY g.qid ORDER BY sqrt(CAST(d2 AS DOUBLE)) / bit_count(mask & ~have), oid) = 1),
g{i + 1} AS (SELECT * FROM s{i} UNION ALL SELECT * FROM g{i} WHERE have = whole)""" for i in range(KAPPA)) + f" SELECT qid, round(cost, 6) AS cost FROM g{KAPPA} WHERE have = whole"


@query("e07_greedy_sum", GREEDY)
def e07(spark, sf):
    return _rounded(co.greedy_sum(asked(spark, sf), objects(spark, sf)))


@query("e08_nearest_union", fill(f"WITH {base_sql()} SELECT qid, round(cost, 6) AS cost FROM ({span_sql('0.5')}) s"))
def e08(spark, sf):
    return _rounded(co.nearest_union(asked(spark, sf), objects(spark, sf)))


@query("e09_anchor_union", fill(f"WITH {base_sql()}, {ANCHOR_SQL} SELECT b.qid, round(least(b.cost, min(ac.cost)), 6) AS cost FROM ({span_sql('0.5')}) b JOIN ac ON ac.qid = b.qid GROUP BY b.qid, b.cost"))
def e09(spark, sf):
    return _rounded(co.anchor_union(asked(spark, sf), objects(spark, sf)))


#: groups of three, within the cost of the nearest union
SPAN_EXACT = fill(f"""WITH {base_sql()}, ub AS ({span_sql('0.5')}), c AS (SELECT q.qid, q.pos, o.px, o.py, {D} AS d2 FROM q JOIN o ON q.kw = o.kw JOIN ub ON ub.qid = q.qid WHERE 0.5 * sqrt(CAST({D} AS DOUBLE)) <= ub.cost + 1e-9)
SELECT x.qid, round(min(0.5 * sqrt(CAST(greatest(x.d2, y.d2, z.d2) AS DOUBLE)) + 0.5 * sqrt(CAST(greatest((x.px - y.px) * (x.px - y.px) + (x.py - y.py) * (x.py - y.py), (x.px - z.px) * (x.px - z.px) + (x.py - z.py) * (x.py - z.py),
    (z.px - y.px) * (z.px - y.px) + (z.py - y.py) * (z.py - y.py)) AS DOUBLE))), 6) AS cost FROM c x JOIN c y ON y.qid = x.qid JOIN c z ON z.qid = x.qid WHERE x.pos = 0 AND y.pos = 1 AND z.pos = 2 GROUP BY x.qid""")


@query("e10_exact_span", SPAN_EXACT)
def e10(spark, sf):
    return _rounded(co.exact_span(asked(spark, sf), objects(spark, sf)))


@query("e12_infeasible", f"WITH q AS (SELECT * FROM {TEXT_Q} t), o AS (SELECT DISTINCT kw FROM {TEXT_KW} t) SELECT DISTINCT qid, kw FROM q WHERE kw NOT IN (SELECT kw FROM o)")
def e12(spark, sf):
    return co.infeasible(frame(spark, sf, "text_query"), frame(spark, sf, "text_kw")).distinct()


@query("e14_weight_sweep", fill("WITH " + base_sql() + " " + " UNION ALL ".join(f"SELECT CAST({a} AS DOUBLE) AS a, qid, round(cost, 6) AS cost FROM ({span_sql(a)}) s" for a in ("0.0", "0.25", "0.5", "0.75", "1.0"))))
def e14(spark, sf):
    near, out = co.nearest_per_word(asked(spark, sf), objects(spark, sf)), None
    for a in (0.0, 0.25, 0.5, 0.75, 1.0):
        part = co.cost_span(near, a).select(F.lit(a).alias("a"), "qid", F.round("cost", 6).alias("cost"))
        out = part if out is None else out.union(part)
    return out


NET_NEAR = f"""WITH RECURSIVE {sp('len', ALL)}, o AS MATERIALIZED (SELECT DISTINCT k.oid, k.kw, p.vid FROM {{poi_kw}} k JOIN {{poi}} p ON p.oid = k.oid), q AS (SELECT qid, kw FROM {{group_word}} g WHERE pos < {KAPPA}),
near AS (SELECT q.qid, q.kw, oid, o.vid, d FROM q JOIN o ON o.kw = q.kw JOIN sp ON sp.s = q.qid AND sp.v = o.vid QUALIFY row_number() OVER (PARTITION BY q.qid, q.kw ORDER BY d, oid) = 1)"""


def _network_near(spark, sf):
    n = net(spark, sf)
    places = frame(spark, sf, "poi").select("oid", "vid")
    objs = objects(spark, sf).select("oid", "kw").distinct().join(places, "oid")
    return n, objs, co.network_nearest_per_word(n, asked(spark, sf).select("qid", F.col("qid").alias("vid"), "kw"), objs)


@query("e13_network_sum", fill(NET_NEAR + " SELECT qid, count(*) AS size, CAST(sum(d) AS BIGINT) AS cost FROM (SELECT DISTINCT qid, oid, d FROM near) x GROUP BY qid"))
def e13(spark, sf):
    return co.network_cost_sum(_network_near(spark, sf)[2])


@query("e13_network_span", fill(NET_NEAR + " SELECT a.qid, 0.5::DOUBLE * max(a.d) + 0.5::DOUBLE * max(s2.d) AS cost FROM near a JOIN near b ON a.qid = b.qid JOIN sp s2 ON s2.s = a.vid AND s2.v = b.vid GROUP BY a.qid"))
def e13s(spark, sf):
    n, objs, near = _network_near(spark, sf)
    return co.network_cost_span(n, near, objs)


def _methods(q, o, best=None, sets=None):
    """Costs by method, for queries of any width.  best, sets: nearest objects of wider queries, if known."""
    near, masks = settled(co.nearest_per_word(q, o, best)), settled(co.by_mask(q, o, sets))
    lists = settled(co.in_reach(q, o, near=near))
    out = [("nearest_sum", co.cost_sum(near)), ("greedy_sum", co.greedy_sum(q, o, masks)), ("exact_sum", co.exact_sum(q, o, masks)), ("nearest_union", co.nearest_union(q, o, near=near)), ("anchor_union", co.anchor_union(q, o, lists=lists)), ("exact_span", co.exact_span(q, o, lists=lists))]
    return out


def _report(q, o, width, *known):
    out = None
    for name, df in _methods(q, o, *known):
        row = df.agg(F.lit(width).alias("words"), F.lit(name).alias("method"), F.count("*").alias("answers"), F.round(F.avg("cost"), 6).alias("mean_cost"))
        out = row if out is None else out.union(row)
    return out


@query("w14_groups", fill(f"WITH {base_sql(5)} SELECT qid, count(*) AS size, round(sum(sqrt(CAST(d2 AS DOUBLE))), 6) AS cost FROM (SELECT DISTINCT qid, oid, d2 FROM near) g GROUP BY qid"))
def w14(spark, sf):
    return co.cost_sum(co.nearest_per_word(asked(spark, sf, 5), objects(spark, sf))).withColumn("cost", F.round("cost", 6))


@query("w14_all_methods")
def w14a(spark, sf):
    """words, method, answers, mean cost for 2 to 5 words."""
    q, o, out = settled(asked(spark, sf, 5)), settled(objects(spark, sf)), None
    known = settled(co.nearest_of_words(q, o)), settled(co.nearest_of_sets(q, o))
    for k in (2, 3, 4, 5):
        part = _report(q.filter(F.col("pos") < k), o, k, *known)
        out = part if out is None else out.union(part)
    return out


@query("w17_consortium")
def w17c(spark, sf):
    """Partners by nation: suppliers' nations as skills, groups of three near each customer, all methods."""
    o = frame(spark, sf, "site").join(frame(spark, sf, "supplier").select(F.col("s_suppkey").alias("sid"), F.col("s_nationkey").cast("string").alias("kw")), "sid").select(F.col("sid").alias("oid"), "px", "py", "kw")
    skills = o.select("kw").distinct()
    few = [r["kw"] for r in skills.orderBy("kw").limit(3).collect()]
    q = frame(spark, sf, "query_point").select("qid", "px", "py", F.posexplode(F.array(*map(F.lit, few))).alias("pos", "kw"))
    return _report(q, o, len(few))


@query("w15_text_groups", exact_sum_sql(base_sql(3, TEXT_Q, TEXT_KW)))
def w15(spark, sf):
    return _rounded(co.exact_sum(frame(spark, sf, "text_query"), frame(spark, sf, "text_kw")))


@query("m12_approximation_ratio")
def m12(spark, sf):
    """method, worst and mean ratio to the exact cost, bound, violations."""
    q, o = settled(asked(spark, sf)), settled(objects(spark, sf))
    near, masks = settled(co.nearest_per_word(q, o)), settled(co.by_mask(q, o))
    lists = settled(co.in_reach(q, o, near=near))
    exact1, exact2 = co.exact_sum(q, o, masks), settled(co.exact_span(q, o, lists=lists))
    out = None
    for name, approx, exact, bound in (("greedy_sum", co.greedy_sum(q, o, masks), exact1, 1 + 1 / 2 + 1 / 3), ("nearest_union", co.nearest_union(q, o, near=near), exact2, 3.0), ("anchor_union", co.anchor_union(q, o, lists=lists), exact2, 2.0)):
        both = approx.select("qid", F.col("cost").alias("x")).join(exact.select("qid", "cost"), "qid").withColumn("ratio", F.when(F.col("cost") > 0, F.col("x") / F.col("cost")).otherwise(1.0))
        row = both.agg(F.lit(name).alias("method"), F.max("ratio").alias("worst"), F.avg("ratio").alias("mean"), F.lit(bound).alias("bound"), F.count(F.when(F.col("ratio") > bound + 1e-9, 1)).alias("violations"))
        out = row if out is None else out.union(row)
    return out


@query("w17_trip", fill("WITH " + base_sql(3, "(SELECT qid, px, py, CAST(i AS INTEGER) AS pos, n.noun AS kw FROM {query_point} qp JOIN {nouns} n ON n.i < 3)", "(SELECT oid, px, py, noun AS kw FROM {poi} p)") + f" SELECT qid, round(cost, 6) AS cost FROM ({span_sql('0.5')}) s"))
def w17(spark, sf):
    """Shop, dine and stay: the first three nouns near each customer."""
    stops = frame(spark, sf, "nouns").filter("i < 3")
    q = frame(spark, sf, "query_point").drop("noun", "adj").crossJoin(F.broadcast(stops)).select("qid", "px", "py", F.col("i").cast("int").alias("pos"), F.col("noun").alias("kw"))
    return _rounded(co.nearest_union(q, frame(spark, sf, "poi").withColumnRenamed("noun", "kw")))
