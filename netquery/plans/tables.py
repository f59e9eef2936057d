"""Queries on the operators around the methods: scans, joins, aggregates, windows, functions."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from netquery.functions import columns as fn
from netquery.operators import relational as rel
from netquery.operators.network import euclid_knn
from netquery.plans.registry import query
from netquery.sources import fixtures
from netquery.sources.fixtures import fill, frame


def q(name: str, sql: str | None = None):
    """Registers f(t), t giving a table or fixture by name."""

    def keep(f):
        query(name, fill(sql) if sql else None)(lambda spark, sf: f(lambda table: frame(spark, sf, table)))
        return f

    return keep


c = F.col
DOLLARS = "CAST(round({} * 100) AS BIGINT)"


def cents(col: str):
    return F.round(c(col) * 100).cast("long")


# --- projection, filter ----------------------------------------------------------------------------------------------
q("h01_parquet_pruned", "SELECT s_suppkey, s_nationkey FROM supplier")(lambda t: t("supplier").select("s_suppkey", "s_nationkey"))
q("h01_parquet_pushdown", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 45")(lambda t: t("lineitem").filter("l_quantity >= 45").select("l_orderkey", "l_quantity"))
q("h04_arithmetic", "SELECT vid, px * 2 + py AS a, px - py AS b, px % 7 AS r FROM {road_vertex} v")(lambda t: t("road_vertex").select("vid", (c("px") * 2 + c("py")).alias("a"), (c("px") - c("py")).alias("b"), (c("px") % 7).alias("r")))
q("h04_rename", "SELECT n_nationkey AS key, n_name AS name FROM nation")(lambda t: t("nation").select(c("n_nationkey").alias("key"), c("n_name").alias("name")))
q("h04_struct_build", "SELECT oid, px, py FROM {poi} p")(lambda t: t("poi").select("oid", F.struct("px", "py").alias("at")).select("oid", "at.px", "at.py"))
q("h04_star_except", "SELECT * EXCLUDE (n_regionkey) FROM nation")(lambda t: t("nation").drop("n_regionkey"))
q("h05_equality", "SELECT oid FROM {poi} p WHERE noun = 'gear'")(lambda t: t("poi").filter(c("noun") == "gear").select("oid"))
q("h05_range", "SELECT o_orderkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 50000")(lambda t: t("orders").filter(c("o_totalprice").between(1000, 50000)).select("o_orderkey"))
q("h05_in_list", "SELECT event_id FROM events WHERE event_type IN (SELECT min(event_type) FROM events UNION SELECT max(event_type) FROM events)")(
    lambda t: t("events").join(F.broadcast(t("events").agg(F.min("event_type").alias("event_type")).union(t("events").agg(F.max("event_type")))), "event_type", "left_semi").select("event_id")
)
q("h05_like", "SELECT page_id FROM pages WHERE url LIKE '%/en/%'")(lambda t: t("pages").filter(c("url").like("%/en/%")).select("page_id"))
q("h05_rlike", "SELECT page_id FROM pages WHERE regexp_matches(url, '^https://[a-z]+')")(lambda t: t("pages").filter(c("url").rlike("^https://[a-z]+")).select("page_id"))
q("h05_null_safe", "SELECT count(*) AS n FROM orders WHERE nullif(o_orderstatus, 'F') IS NOT DISTINCT FROM NULL")(lambda t: t("orders").filter(F.nullif("o_orderstatus", F.lit("F")).eqNullSafe(F.lit(None))).agg(F.count("*").alias("n")))
q("h05_box", "SELECT oid FROM {poi} p WHERE px BETWEEN 100 AND 900 AND py BETWEEN 100 AND 900")(lambda t: t("poi").filter(c("px").between(100, 900) & c("py").between(100, 900)).select("oid"))
q("h05_circle", "SELECT oid FROM {poi} p WHERE (px - 1000) * (px - 1000) + (py - 1000) * (py - 1000) <= 640000")(lambda t: t("poi").filter((c("px") - 1000) * (c("px") - 1000) + (c("py") - 1000) * (c("py") - 1000) <= 640000).select("oid"))

# --- joins -----------------------------------------------------------------------------------------------------------
OC = "FROM orders o {} JOIN (SELECT * FROM customer WHERE c_custkey % 3 <> 1) c ON o_custkey = c_custkey"
for how, word in (("inner", ""), ("left", "LEFT"), ("right", "RIGHT"), ("full", "FULL")):
    q(f"h06_{how}", "SELECT o_orderkey, c_custkey " + OC.format(word))(lambda t, how=how: t("orders").join(t("customer").filter("c_custkey % 3 <> 1"), c("o_custkey") == c("c_custkey"), how).select("o_orderkey", "c_custkey"))
q("h06_multi_key", "SELECT a.oid AS a, b.oid AS b FROM {poi} a JOIN {poi} b ON a.noun = b.noun AND a.adj = b.adj AND a.brand = b.brand AND a.oid < b.oid")(
    lambda t: t("poi").alias("x").join(t("poi").alias("y"), (c("x.noun") == c("y.noun")) & (c("x.adj") == c("y.adj")) & (c("x.brand") == c("y.brand")) & (c("x.oid") < c("y.oid"))).select(c("x.oid").alias("a"), c("y.oid").alias("b"))
)
for hint in ("broadcast", "shuffle_hash", "merge"):
    q(f"h06_{hint}", "SELECT s_suppkey, n_name FROM supplier JOIN nation ON s_nationkey = n_nationkey")(lambda t, hint=hint: t("supplier").join(t("nation").hint(hint), c("s_nationkey") == c("n_nationkey")).select("s_suppkey", "n_name"))
q("h07_semi", "SELECT p_partkey FROM part WHERE p_partkey IN (SELECT l_partkey FROM lineitem WHERE l_quantity = 50)")(lambda t: t("part").join(t("lineitem").filter("l_quantity = 50"), c("p_partkey") == c("l_partkey"), "left_semi").select("p_partkey"))
q("h07_anti", "SELECT p_partkey FROM part WHERE NOT EXISTS (SELECT 1 FROM lineitem WHERE l_quantity = 50 AND l_partkey = p_partkey)")(lambda t: t("part").join(t("lineitem").filter("l_quantity = 50"), c("p_partkey") == c("l_partkey"), "left_anti").select("p_partkey"))
q("h07_null_aware_anti", "SELECT c_custkey FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders)")(lambda t: t("customer").join(t("orders"), c("c_custkey") == c("o_custkey"), "left_anti").select("c_custkey"))
q("h08_cross_nearest", "SELECT a.sid AS a, b.sid AS b FROM {site} a, {site} b WHERE a.sid <> b.sid QUALIFY row_number() OVER (PARTITION BY a.sid ORDER BY (a.px - b.px) * (a.px - b.px) + (a.py - b.py) * (a.py - b.py), b.sid) = 1")(
    lambda t: euclid_knn(t("site").select(c("sid").alias("qid"), "px", "py"), t("site").select(c("sid").alias("oid"), "px", "py"), 8).filter("qid <> oid").groupBy(c("qid").alias("a")).agg(F.min(F.struct("rank", "oid")).alias("x")).select("a", c("x.oid").alias("b"))
)
q("h08_theta_lt", "SELECT a.n_nationkey AS a, count(*) AS n FROM nation a JOIN nation b ON a.n_name < b.n_name GROUP BY a.n_nationkey")(
    lambda t: t("nation").alias("a").join(F.broadcast(t("nation").alias("b")), c("a.n_name") < c("b.n_name")).groupBy(c("a.n_nationkey").alias("a")).agg(F.count("*").alias("n"))
)
fixtures.SQL["gears"] = "SELECT oid, px AS ox, py AS oy FROM {poi} p WHERE noun = 'gear'"
q("h09_band_join", "SELECT qid, oid FROM {query_point} q JOIN {gears} o ON abs(q.px - o.ox) <= 10")(lambda t: rel.band_join(t("query_point").select("qid", "px"), t("gears").select("oid", "ox"), "px", "ox", 10).select("qid", "oid"))
q("h09_box_join", "SELECT qid, oid FROM {query_point} q JOIN {gears} o ON abs(q.px - o.ox) <= 50 AND abs(q.py - o.oy) <= 50")(
    lambda t: rel.band_join(t("query_point").select("qid", "px", "py"), t("gears"), "px", "ox", 50).filter(F.abs(c("py") - c("oy")) <= 50).select("qid", "oid")
)
q("h10_knn_join", "SELECT qid, oid FROM {query_point} q, {gears} o QUALIFY row_number() OVER (PARTITION BY qid ORDER BY (px - ox) * (px - ox) + (py - oy) * (py - oy), oid) <= 2")(
    lambda t: euclid_knn(t("query_point"), t("gears").select("oid", c("ox").alias("px"), c("oy").alias("py")), 2).select("qid", "oid")
)
fixtures.SQL["clicks"] = "SELECT event_id, user_id, epoch_us(ts) AS us, event_type, value FROM {events} e"
SPARK_CLICKS = "SELECT event_id, user_id, unix_micros(CAST(ts AS TIMESTAMP)) AS us, event_type, value FROM {events} e"


def clicks(t):
    return t("events").select("event_id", "user_id", F.unix_micros(c("ts").cast("timestamp")).alias("us"), "event_type", "value")


LEFT, RIGHT = "(SELECT * FROM {clicks} x WHERE event_id % 2 = 0)", "(SELECT user_id, us, event_id AS other FROM {clicks} y WHERE event_id % 2 = 1)"
SIDES = lambda t: (clicks(t).filter("event_id % 2 = 0").select("event_id", "user_id", "us"), clicks(t).filter("event_id % 2 = 1").select("user_id", "us", c("event_id").alias("other")))
HOUR = 3_600_000_000


def asof_sql(op: str, pick: str, tolerance: str = "") -> str:
    return f"SELECT l.event_id, (SELECT {pick}(r.other, (r.us, r.other)) FROM {RIGHT} r WHERE r.user_id = l.user_id AND r.us {op} l.us{tolerance}) AS other FROM {LEFT} l"


q("h11_asof_backward", asof_sql("<=", "arg_max"))(lambda t: rel.asof_join(*SIDES(t), "us", ["user_id"], "other").select("event_id", "other"))
q("h11_asof_forward", asof_sql(">=", "arg_min"))(lambda t: rel.asof_join(*SIDES(t), "us", ["user_id"], "other", "forward").select("event_id", "other"))
q("h11_asof_tolerance", asof_sql("<=", "arg_max", f" AND r.us >= l.us - {6 * HOUR}"))(lambda t: rel.asof_join(*SIDES(t), "us", ["user_id"], "other", tolerance=6 * HOUR).select("event_id", "other"))
q("h12_within_minutes", f"SELECT l.event_id, other FROM {LEFT} l JOIN {RIGHT} r ON r.user_id = l.user_id AND r.us BETWEEN l.us - {HOUR} AND l.us + {HOUR}")(
    lambda t: rel.interval_join(SIDES(t)[0], SIDES(t)[1].withColumnRenamed("us", "us2"), "us", "us2", HOUR, HOUR, ["user_id"]).select("event_id", "other")
)
q("h13_lateral_topk", "SELECT n.noun, x.oid FROM {nouns} n, LATERAL (SELECT oid FROM {poi} p WHERE p.noun = n.noun ORDER BY px, oid LIMIT 3) x")(
    # ranked before the lateral join: a correlated ORDER BY ... LIMIT gives other rows once its input has many partitions
    lambda t: t("poi").sparkSession.sql("SELECT n.noun, x.oid FROM {n} n, LATERAL (SELECT oid FROM {p} p WHERE p.noun = n.noun) x", n=t("nouns"), p=rel.top_per_group(t("poi").select("noun", "oid", "px"), ["noun"], [c("px"), c("oid")], 3))
)
q("h13_lateral_explode", "SELECT p_partkey, unnest(string_split(p_name, ' ')) AS word FROM part")(lambda t: t("part").select("p_partkey", F.explode(F.split("p_name", " ")).alias("word")))

# --- aggregates ------------------------------------------------------------------------------------------------------
AGGS = {
    "count": ("count(*)", lambda: F.count("*")), "sum": ("CAST(sum(l_quantity) AS BIGINT)", lambda: F.sum("l_quantity").cast("long")), "avg": ("round(avg(l_quantity), 6)", lambda: F.round(F.avg("l_quantity"), 6)),
    "stddev_var": ("round(stddev_samp(l_quantity) + var_pop(l_quantity), 6)", lambda: F.round(F.stddev_samp("l_quantity") + F.var_pop("l_quantity"), 6)),
    "corr_covar": ("round(corr(l_quantity, l_linenumber) + covar_pop(l_quantity, l_linenumber), 6)", lambda: F.round(F.corr("l_quantity", "l_linenumber") + F.covar_pop("l_quantity", "l_linenumber"), 6)),
    "min_by": ("arg_min(l_orderkey, (l_quantity, l_orderkey))", lambda: F.min(F.struct("l_quantity", "l_orderkey"))["l_orderkey"]), "max_by": ("arg_max(l_orderkey, (l_quantity, l_orderkey))", lambda: F.max(F.struct("l_quantity", "l_orderkey"))["l_orderkey"]),
    "bit_and": ("bit_and(l_linenumber)", lambda: F.bit_and("l_linenumber")), "bit_or": ("bit_or(l_linenumber)", lambda: F.bit_or("l_linenumber")), "bool_and": ("bool_and(l_quantity > 0)", lambda: F.bool_and(c("l_quantity") > 0)),
    "filtered_agg": ("count(*) FILTER (l_returnflag = 'R')", lambda: F.count(F.when(c("l_returnflag") == "R", 1))), "count_distinct": ("count(DISTINCT l_partkey)", lambda: F.countDistinct("l_partkey")),
    "percentile": ("quantile_cont(l_quantity, 0.5)", lambda: F.percentile("l_quantity", 0.5)), "min_max": ("max(l_quantity) - min(l_quantity)", lambda: F.max("l_quantity") - F.min("l_quantity")),
    "listagg": ("string_agg(DISTINCT l_returnflag, ',' ORDER BY l_returnflag)", lambda: F.array_join(F.array_sort(F.collect_set("l_returnflag")), ",")),
    "collect_sorted": ("array_to_string(list_sort(list(DISTINCT l_linenumber)), '-')", lambda: F.array_join(F.array_sort(F.collect_set("l_linenumber")), "-")),
}
for name, (sql, make) in AGGS.items():
    q(f"h14_{name}", f"SELECT l_suppkey, {sql} AS x FROM lineitem GROUP BY l_suppkey")(lambda t, make=make: t("lineitem").groupBy("l_suppkey").agg(make().alias("x")))
q("h15_distinct", "SELECT DISTINCT l_returnflag, l_linestatus FROM lineitem")(lambda t: t("lineitem").select("l_returnflag", "l_linestatus").distinct())
q("h15_approx_count_distinct")(lambda t: t("lineitem").agg(F.approx_count_distinct("l_partkey", 0.02).alias("approx"), F.countDistinct("l_partkey").alias("exact")))
q("h15_percentile_approx")(lambda t: t("lineitem").agg(F.percentile_approx("l_extendedprice", [0.25, 0.5, 0.75], 1000).alias("p")).select(F.explode("p").alias("p")))
q("h15_mode", "SELECT l_suppkey, l_linenumber AS x FROM (SELECT l_suppkey, l_linenumber, count(*) AS n FROM lineitem GROUP BY ALL) z QUALIFY row_number() OVER (PARTITION BY l_suppkey ORDER BY n DESC, l_linenumber) = 1")(
    lambda t: t("lineitem").groupBy("l_suppkey", "l_linenumber").count().groupBy("l_suppkey").agg(F.min(F.struct(-c("count"), "l_linenumber")).alias("x")).select("l_suppkey", c("x.l_linenumber").alias("x"))
)
DIMS = "SELECT {} AS n FROM orders GROUP BY {}"
q("h16_cube", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY CUBE (o_orderstatus, o_orderpriority)")(lambda t: t("orders").cube("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("h16_rollup", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY ROLLUP (o_orderstatus, o_orderpriority)")(lambda t: t("orders").rollup("o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n")))
q("h16_grouping_sets", "SELECT o_orderstatus, o_orderpriority, count(*) AS n FROM orders GROUP BY GROUPING SETS ((o_orderstatus), (o_orderpriority))")(
    lambda t: t("orders").groupingSets([["o_orderstatus"], ["o_orderpriority"]], "o_orderstatus", "o_orderpriority").agg(F.count("*").alias("n"))
)
q("h16_pivot", "SELECT l_returnflag, count(*) FILTER (l_linestatus = 'F') AS f, count(*) FILTER (l_linestatus = 'O') AS o FROM lineitem GROUP BY l_returnflag")(
    lambda t: t("lineitem").groupBy("l_returnflag").pivot("l_linestatus", ["F", "O"]).agg(F.count(F.lit(1))).select("l_returnflag", F.coalesce("F", F.lit(0)).alias("f"), F.coalesce("O", F.lit(0)).alias("o"))
)
q("h16_unpivot", "SELECT vid, 'px' AS axis, px AS at FROM {road_vertex} a UNION ALL SELECT vid, 'py' AS axis, py AS at FROM {road_vertex} b")(lambda t: t("road_vertex").unpivot("vid", ["px", "py"], "axis", "at"))

# --- windows, order, sets --------------------------------------------------------------------------------------------
RANKS = {"row_number": F.row_number, "rank": F.rank, "dense_rank": F.dense_rank, "percent_rank": F.percent_rank, "cume_dist": F.cume_dist}
for name, make in RANKS.items():
    ties = ", oid" if name == "row_number" else ""
    real = name in ("percent_rank", "cume_dist")
    expr = f"{name}() OVER (PARTITION BY noun ORDER BY px{ties})"
    q(f"h17_{name}", f"SELECT oid, {f'round({expr}, 9)' if real else f'CAST({expr} AS INTEGER)'} AS r FROM {{poi}} p")(
        lambda t, make=make, ties=ties, real=real: t("poi").select("oid", (F.round(make().over(W.partitionBy("noun").orderBy("px")), 9) if real else make().over(W.partitionBy("noun").orderBy("px", *(["oid"] if ties else [])))).alias("r"))
    )
q("h17_ntile", "SELECT oid, CAST(ntile(4) OVER (PARTITION BY noun ORDER BY px, oid) AS INTEGER) AS r FROM {poi} p")(lambda t: t("poi").select("oid", F.ntile(4).over(W.partitionBy("noun").orderBy("px", "oid")).alias("r")))
EV = lambda: W.partitionBy("user_id").orderBy("ts", "event_id")
EVS = "OVER (PARTITION BY user_id ORDER BY ts, event_id{})"
ANALYTIC = {
    "lag": ("lag(event_id) " + EVS.format(""), lambda: F.lag("event_id").over(EV())), "lead": ("lead(event_id, 2) " + EVS.format(""), lambda: F.lead("event_id", 2).over(EV())),
    "first_last": ("first_value(event_id) " + EVS.format("") + " + last_value(event_id) " + EVS.format(" ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING"), lambda: F.first("event_id").over(EV()) + F.last("event_id").over(EV().rowsBetween(W.unboundedPreceding, W.unboundedFollowing))),
    "nth_value": ("nth_value(event_id, 2) " + EVS.format(""), lambda: F.nth_value("event_id", 2).over(EV())), "rows_frame": ("CAST(sum(event_id) " + EVS.format(" ROWS BETWEEN 2 PRECEDING AND CURRENT ROW") + " AS BIGINT)", lambda: F.sum("event_id").over(EV().rowsBetween(-2, 0))),
    "running_sum": ("CAST(sum(event_id) " + EVS.format("") + " AS BIGINT)", lambda: F.sum("event_id").over(EV())),
    "range_frame": ("count(*) OVER (PARTITION BY user_id ORDER BY event_id RANGE BETWEEN 100 PRECEDING AND CURRENT ROW)", lambda: F.count("*").over(W.partitionBy("user_id").orderBy("event_id").rangeBetween(-100, 0))),
}
for name, (sql, make) in ANALYTIC.items():
    q(f"h18_{name}", f"SELECT event_id, {sql} AS x FROM events")(lambda t, make=make: t("events").select("event_id", make().alias("x")))
q("h18_gaps_islands", f"""WITH f AS (SELECT user_id, us, CASE WHEN us - lag(us) OVER (PARTITION BY user_id ORDER BY us) <= {6 * HOUR} THEN 0 ELSE 1 END AS fresh FROM {{clicks}} x), g AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY us ROWS UNBOUNDED PRECEDING) AS g FROM f)
SELECT user_id, min(us) AS "start", max(us) AS "end", count(*) AS n FROM g GROUP BY user_id, g""")(lambda t: rel.gaps_islands(clicks(t).select("user_id", "us"), "user_id", "us", 6 * HOUR))
q("h19_sort_limit", "SELECT oid, px FROM {poi} p ORDER BY px DESC, oid LIMIT 20")(lambda t: t("poi").select("oid", "px").orderBy(F.desc("px"), "oid").limit(20))
q("h19_offset", "SELECT oid FROM {poi} p ORDER BY oid LIMIT 10 OFFSET 30")(lambda t: t("poi").select("oid").orderBy("oid").offset(30).limit(10))
q("h19_topk_per_group", "SELECT noun, oid, CAST(row_number() OVER (PARTITION BY noun ORDER BY px DESC, oid) AS INTEGER) AS rank FROM {poi} p QUALIFY rank <= 5")(lambda t: rel.top_per_group(t("poi").select("noun", "oid", "px"), ["noun"], [F.desc("px"), c("oid")], 5).drop("px"))
A, B = "SELECT px % 50 AS x FROM {poi} a", "SELECT py % 60 AS x FROM {site} b"
for name, word in (("union_all", "UNION ALL"), ("union", "UNION"), ("intersect", "INTERSECT"), ("intersect_all", "INTERSECT ALL"), ("except", "EXCEPT"), ("except_all", "EXCEPT ALL")):
    q(f"h20_{name}", f"{A} {word} {B}")(
        lambda t, name=name: (lambda a, b: {"union_all": a.unionAll, "union": lambda y: a.union(y).distinct(), "intersect": a.intersect, "intersect_all": a.intersectAll, "except": a.subtract, "except_all": a.exceptAll}[name](b))(
            t("poi").select((c("px") % 50).alias("x")), t("site").select((c("py") % 60).alias("x"))
        )
    )
q("h20_union_by_name", "SELECT oid, px FROM {poi} a UNION ALL SELECT sid AS oid, px FROM {site} b")(lambda t: t("poi").select("oid", "px").unionByName(t("site").select("px", c("sid").alias("oid"))))
q("h20_symmetric_difference", f"({A} EXCEPT {B}) UNION ALL ({B} EXCEPT {A})")(lambda t: (lambda a, b: a.subtract(b).unionAll(b.subtract(a)))(t("poi").select((c("px") % 50).alias("x")), t("site").select((c("py") % 60).alias("x"))))

# --- functions: (name, table, key, SQL, column) ----------------------------------------------------------------------
FUNCTIONS = [
    ("h21_split_part", "part", "p_partkey", "split_part(p_name, ' ', 2)", lambda: F.split_part("p_name", F.lit(" "), F.lit(2))),
    ("h21_lower_upper", "part", "p_partkey", "upper(p_name) || lower(p_type)", lambda: F.concat(F.upper("p_name"), F.lower("p_type"))),
    ("h21_trim_pad", "part", "p_partkey", "lpad(trim(p_name), 20, '*')", lambda: F.lpad(F.trim("p_name"), 20, "*")),
    ("h21_regexp_extract_all", "part", "p_partkey", "len(regexp_extract_all(p_name, '[aeiou]'))", lambda: F.size(F.regexp_extract_all("p_name", F.lit("([aeiou])"))).cast("long")),
    ("h21_regexp_replace", "part", "p_partkey", "regexp_replace(p_name, '[aeiou]', '_', 'g')", lambda: F.regexp_replace("p_name", "[aeiou]", "_")),
    ("h21_concat_ws", "part", "p_partkey", "concat_ws('-', p_name, p_brand)", lambda: F.concat_ws("-", "p_name", "p_brand")),
    ("h21_length", "part", "p_partkey", "length(p_name)", lambda: F.length("p_name").cast("long")),
    ("h21_substring", "part", "p_partkey", "substr(p_name, 2, 4)", lambda: F.substring("p_name", 2, 4)),
    ("h21_levenshtein", "part", "p_partkey", "levenshtein(p_name, p_type)", lambda: F.levenshtein("p_name", "p_type").cast("long")),
    ("h21_translate", "part", "p_partkey", "translate(p_name, 'abc', 'xyz')", lambda: F.translate("p_name", "abc", "xyz")),
    ("h21_instr", "part", "p_partkey", "instr(p_name, ' ')", lambda: F.instr("p_name", " ").cast("long")),
    ("h21_reverse", "part", "p_partkey", "reverse(p_name)", lambda: F.reverse("p_name")),
    ("h21_repeat", "part", "p_partkey", "repeat(p_brand, 2)", lambda: F.repeat("p_brand", 2)),
    ("h22_date_trunc", "orders", "o_orderkey", "CAST(date_trunc('month', o_orderdate) AS DATE)", lambda: F.trunc("o_orderdate", "month")),
    ("h22_extract_parts", "orders", "o_orderkey", "year(o_orderdate) * 10000 + month(o_orderdate) * 100 + day(o_orderdate)", lambda: (F.year("o_orderdate") * 10000 + F.month("o_orderdate") * 100 + F.day("o_orderdate")).cast("long")),
    ("h22_dayofweek", "orders", "o_orderkey", "dayofweek(o_orderdate) + 1", lambda: F.dayofweek("o_orderdate").cast("long")),
    ("h22_datediff", "orders", "o_orderkey", "date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE))", lambda: F.datediff("o_orderdate", F.lit("1995-01-01").cast("date")).cast("long")),
    ("h22_add_months", "orders", "o_orderkey", "CAST(CAST(o_orderdate AS DATE) + INTERVAL 1 MONTH AS DATE)", lambda: F.add_months("o_orderdate", 1)),
    ("h22_interval_add", "orders", "o_orderkey", "CAST(o_orderdate + INTERVAL 36 HOUR AS DATE)", lambda: (c("o_orderdate") + F.expr("INTERVAL 36 HOURS")).cast("date")),
    ("h22_unix_micros", "events", "event_id", "epoch_us(ts)", lambda: F.unix_micros(c("ts").cast("timestamp"))),
    ("h22_last_day", "orders", "o_orderkey", "last_day(CAST(o_orderdate AS DATE))", lambda: F.last_day("o_orderdate")),
    ("h23_sqrt_pow", "road_vertex", "vid", "round(sqrt(abs(px)) + pow(py % 10, 2), 6)", lambda: F.round(F.sqrt(F.abs("px")) + F.pow(c("py") % 10, 2), 6)),
    ("h23_abs_sign", "road_vertex", "vid", "abs(px - 500) + CAST(sign(px - 500) AS BIGINT)", lambda: F.abs(c("px") - 500) + F.signum((c("px") - 500).cast("double")).cast("long")),
    ("h23_ceil_floor_round", "part", "p_partkey", "CAST(ceil(p_retailprice) * 3 + floor(p_retailprice) AS BIGINT)", lambda: (F.ceil("p_retailprice") * 3 + F.floor("p_retailprice")).cast("long")),
    ("h23_least_greatest", "road_vertex", "vid", "least(px, py) * 3 + greatest(px, py)", lambda: F.least("px", "py") * 3 + F.greatest("px", "py")),
    ("h23_trig", "road_vertex", "vid", "round(sin(px) + cos(py) + atan2(py, px + 1), 6)", lambda: F.round(F.sin("px") + F.cos("py") + F.atan2("py", c("px") + 1), 6)),
    ("h23_log_exp", "part", "p_partkey", "round(ln(p_retailprice) + exp(p_size / 50.0::DOUBLE), 6)", lambda: F.round(F.ln("p_retailprice") + F.exp(c("p_size") / 50.0), 6)),
    ("h23_shift", "part", "p_partkey", "(p_partkey << 3) + (p_partkey >> 2)", lambda: F.shiftleft("p_partkey", 3) + F.shiftright("p_partkey", 2)),
    ("h23_bit_count", "part", "p_partkey", "CAST(bit_count(p_partkey) AS BIGINT)", lambda: F.bit_count("p_partkey").cast("long")),
    ("h23_bit_ops", "part", "p_partkey", "(p_partkey & 12) + (p_partkey | 3) + xor(p_partkey, 5)", lambda: c("p_partkey").bitwiseAND(12) + c("p_partkey").bitwiseOR(3) + c("p_partkey").bitwiseXOR(5)),
    ("h23_pmod", "road_vertex", "vid", "((px - 700) % 7 + 7) % 7", lambda: F.pmod(c("px") - 700, F.lit(7))),
    ("h24_transform", "embeddings", "vec_id", "round(list_sum(list_transform(embedding, lambda x: x::DOUBLE * x::DOUBLE)), 4)", lambda: F.round(F.aggregate(F.transform("embedding", lambda x: x.cast("double") * x.cast("double")), F.lit(0.0), lambda s, x: s + x), 4)),
    ("h24_filter", "embeddings", "vec_id", "len(list_filter(embedding, lambda x: x > 0))", lambda: F.size(F.filter("embedding", lambda x: x > 0)).cast("long")),
    ("h24_zip_with", "embeddings", "vec_id", "round(list_inner_product(embedding::DOUBLE[], list_reverse(embedding)::DOUBLE[]), 4)", lambda: F.round(F.aggregate(F.zip_with("embedding", F.reverse("embedding"), lambda a, b: a.cast("double") * b.cast("double")), F.lit(0.0), lambda s, x: s + x), 4)),
    ("h24_array_sort", "embeddings", "vec_id", "list_sort(embedding)[1]::DOUBLE", lambda: F.array_sort("embedding")[0].cast("double")),
    ("h24_slice", "embeddings", "vec_id", "embedding[3:5][2]::DOUBLE", lambda: F.slice("embedding", 3, 3)[1].cast("double")),
    ("h24_min_max", "embeddings", "vec_id", "list_max(embedding)::DOUBLE - list_min(embedding)::DOUBLE", lambda: F.array_max("embedding").cast("double") - F.array_min("embedding").cast("double")),
    ("h24_distinct_size", "part", "p_partkey", "len(list_distinct(string_split(p_name, '')))", lambda: F.size(F.array_distinct(F.split("p_name", ""))).cast("long")),
    ("h24_contains", "part", "p_partkey", "list_contains(string_split(p_name, ' '), 'gear')", lambda: F.array_contains(F.split("p_name", " "), "gear")),
    ("h24_sequence", "part", "p_partkey", "list_sum(range(1, p_size + 1))::BIGINT", lambda: F.aggregate(F.sequence(F.lit(1), "p_size"), F.lit(0).cast("long"), lambda s, x: s + x)),
    ("h24_set_ops", "part", "p_partkey", "len(list_intersect(list_distinct(string_split(p_name, '')), list_distinct(string_split(p_type, ''))))", lambda: F.size(F.array_intersect(F.split("p_name", ""), F.split("p_type", ""))).cast("long")),
    ("h24_flatten", "part", "p_partkey", "array_to_string(flatten([string_split(p_name, ' '), string_split(p_brand, '#')]), '/')", lambda: F.array_join(F.flatten(F.array(F.split("p_name", " "), F.split("p_brand", "#"))), "/")),
    ("h25_map_lookup", "part", "p_partkey", "CASE p_type WHEN NULL THEN 0 ELSE length(p_type) END", lambda: F.element_at(F.map_from_arrays(F.array("p_type"), F.array(F.length("p_type"))), c("p_type")).cast("long")),
    ("h25_keys_values", "part", "p_partkey", "p_name || p_brand", lambda: F.array_join(F.map_values(F.create_map(F.lit("a"), "p_name", F.lit("b"), "p_brand")), "")),
    ("h25_transform_values", "part", "p_partkey", "p_size * 2 + 1", lambda: F.element_at(F.transform_values(F.create_map(F.lit("s"), "p_size"), lambda k, v: v * 2 + 1), "s").cast("long")),
    ("h25_struct_order", "part", "p_partkey", "CASE WHEN (p_size, p_partkey) < (25, 100) THEN 1 ELSE 0 END::BIGINT", lambda: (F.struct("p_size", "p_partkey") < F.struct(F.lit(25), F.lit(100).cast("long"))).cast("long")),
    ("h26_get_json_object", "events", "event_id", "json_extract_string(props, '$.k')", lambda: F.get_json_object("props", "$.k")),
    ("h26_from_json", "events", "event_id", "CAST(json_extract(props, '$.k') AS BIGINT)", lambda: F.from_json("props", "k long")["k"]),
    ("h26_parse_url_host", "pages", "page_id", "regexp_extract(url, '://([^/?#]*)', 1)", lambda: F.parse_url("url", F.lit("HOST"))),
    ("h26_parse_url_query", "pages", "page_id", "nullif(regexp_extract(url, '\\?([^#]*)', 1), '')", lambda: F.parse_url("url", F.lit("QUERY"))),
    ("h26_title_of", "pages", "page_id", "regexp_extract(html, '(?s)<title>(.*?)</title>', 1)", lambda: fn.title_of(c("html"))),
    ("h26_strip_tags", "pages", "page_id", "sha256(trim(regexp_replace(regexp_replace(regexp_replace(html, '<(script|style)[^>]*>.*?</(script|style)>', ' ', 'gs'), '<[^>]*>', ' ', 'gs'), '[\\t\\n\\f\\r \\x0B]+', ' ', 'gs')))", lambda: F.sha2(fn.strip_tags(c("html")), 256)),
    ("h27_when_otherwise", "orders", "o_orderkey", "CASE WHEN o_totalprice > 100000 THEN 'high' WHEN o_totalprice > 50000 THEN 'mid' ELSE 'low' END", lambda: F.when(c("o_totalprice") > 100000, "high").when(c("o_totalprice") > 50000, "mid").otherwise("low")),
    ("h27_coalesce_nullif", "orders", "o_orderkey", "coalesce(nullif(o_orderstatus, 'F'), 'none')", lambda: F.coalesce(F.nullif("o_orderstatus", F.lit("F")), F.lit("none"))),
    ("h27_try_cast", "part", "p_partkey", "TRY_CAST(split_part(p_brand, '#', 2) AS BIGINT)", lambda: F.split_part("p_brand", F.lit("#"), F.lit(2)).try_cast("long")),
    ("h27_try_divide", "part", "p_partkey", "CASE WHEN p_size % 5 = 0 THEN NULL ELSE round(p_partkey / (p_size % 5), 6) END", lambda: F.round(F.try_divide(c("p_partkey").cast("double"), c("p_size") % 5), 6)),
    ("h27_infinity_as_null", "part", "p_partkey", "CASE WHEN p_size > 25 THEN NULL ELSE p_size::DOUBLE END", lambda: fn.finite(F.when(c("p_size") > 25, float("inf")).otherwise(c("p_size").cast("double")))),
]
for name, table, key, sql, make in FUNCTIONS:
    source = f"{{{table}}} t0" if table in fixtures.SQL else table
    text = f"SELECT {key}, " + sql.replace("{", "{{").replace("}", "}}") + f" AS x FROM {source}"
    q(name, text)(lambda t, table=table, key=key, make=make: t(table).select(key, make().alias("x")))

# --- subqueries, sampling, surface -----------------------------------------------------------------------------------


def both(name: str, sql: str) -> None:
    """The same text in both engines."""
    tables = sorted({w for w in fixtures.BASE if f" {w}" in sql})
    q(name, sql)(lambda t: t(tables[0]).sparkSession.sql(" ".join(f"{{{w}}}" if w in tables else w for w in sql.replace("(", "( ").replace(")", " )").split()), **{w: t(w) for w in tables}))


both("h28_scalar", "SELECT p_partkey FROM part WHERE p_retailprice > (SELECT avg(p_retailprice) FROM part)")
both("h28_exists", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 100000)")
both("h28_not_exists", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey)")
both("h28_in", "SELECT s_suppkey FROM supplier WHERE s_nationkey IN (SELECT n_nationkey FROM nation WHERE n_regionkey = 1)")
both("h28_correlated_max", "SELECT o_orderkey FROM orders AS a WHERE o_totalprice = (SELECT max(o_totalprice) FROM orders AS b WHERE b.o_custkey = a.o_custkey)")
both("h28_cte", "WITH big AS (SELECT o_custkey, count(*) AS n FROM orders GROUP BY o_custkey) SELECT n, count(*) AS customers FROM big GROUP BY n")
both("h28_recursive_path_hops", "WITH RECURSIVE hop(v, n) AS (SELECT 0, 0 UNION ALL SELECT v + 1, n + 1 FROM hop WHERE n < 20) SELECT v, n FROM hop, region WHERE r_regionkey = 0")
q("h29_hash_sample", "SELECT c_custkey FROM customer WHERE (c_custkey * 7919) % 1000 < 100")(lambda t: t("customer").filter((c("c_custkey") * 7919) % 1000 < 100).select("c_custkey"))
q("h29_bernoulli")(lambda t: t("customer").sample(0.1, seed=3).select("c_custkey"))
q("h29_stratified")(lambda t: t("customer").sampleBy("c_mktsegment", {"BUILDING": 0.5, "MACHINERY": 0.1}, seed=3).select("c_custkey", "c_mktsegment"))
q("h29_reservoir")(lambda t: t("customer").orderBy(F.xxhash64("c_custkey", F.lit(5)), "c_custkey").limit(100).select("c_custkey"))
HAV = "round(2 * 6371.0088 * asin(sqrt(least(pow(sin(radians((py + 100) / 1000.0::DOUBLE - py / 1000.0::DOUBLE) / 2), 2) + cos(radians(py / 1000.0::DOUBLE)) * cos(radians((py + 100) / 1000.0::DOUBLE)) * pow(sin(radians(0.5) / 2), 2), 1.0))), 5)"
q("h35_pandas_haversine", f"SELECT vid, {HAV} AS km FROM {{road_vertex}} v")(lambda t: t("road_vertex").select("vid", F.round(fn.pandas_haversine(c("py") / 1000.0, F.lit(0.0), (c("py") + 100) / 1000.0, F.lit(0.5)), 5).alias("km")))
q("h35_arrow_manhattan", "SELECT u, v, abs(a.px - b.px) + abs(a.py - b.py) AS d FROM {road_edge} e JOIN {road_vertex} a ON a.vid = u JOIN {road_vertex} b ON b.vid = v")(
    lambda t: t("road_edge").join(t("road_vertex").select(c("vid").alias("u"), c("px").alias("x"), c("py").alias("y")), "u").join(t("road_vertex").select(c("vid").alias("v"), "px", "py"), "v").select("u", "v", fn.arrow_manhattan("x", "y", "px", "py").alias("d"))
)
q("h36_weighted_median", "SELECT u, CAST(min(len) AS DOUBLE) AS m FROM (SELECT u, len, sum(cap) OVER (PARTITION BY u ORDER BY len) AS s, sum(cap) OVER (PARTITION BY u) AS w FROM {road_edge} e) x WHERE 2 * s >= w GROUP BY u")(
    lambda t: t("road_edge").groupBy("u").agg(fn.weighted_median(c("len").cast("double"), c("cap").cast("double")).alias("m"))
)
q("h37_cells_of_circle", """SELECT qid, cx, cy FROM (SELECT qid, px, py, unnest(range(CAST(floor((px - 90) / 100) AS BIGINT), CAST(floor((px + 90) / 100) AS BIGINT) + 1)) AS cx FROM {query_point} q) a,
LATERAL (SELECT unnest(range(CAST(floor((py - 90) / 100) AS BIGINT), CAST(floor((py + 90) / 100) AS BIGINT) + 1)) AS cy) b
WHERE pow(greatest(cx * 100 - px, px - cx * 100 - 99, 0), 2) + pow(greatest(cy * 100 - py, py - cy * 100 - 99, 0), 2) <= 8100""")(
    lambda t: t("query_point").lateralJoin(fn.CellsOfCircle(c("px").outer(), c("py").outer(), F.lit(90), F.lit(100))).select("qid", "cx", "cy")
)
q("h38_cogroup_flows", "SELECT c_nationkey AS nation, count(DISTINCT c_custkey) AS customers, count(DISTINCT s_suppkey) AS suppliers FROM customer JOIN supplier ON s_nationkey = c_nationkey GROUP BY c_nationkey")(
    lambda t: t("customer").groupBy("c_nationkey").cogroup(t("supplier").groupBy("s_nationkey")).applyInPandas(lambda a, b: __import__("pandas").DataFrame({"nation": a["c_nationkey"][:1], "customers": [len(a)] if len(a) else [], "suppliers": [len(b)] if len(a) else []}).query("suppliers > 0"), "nation int, customers long, suppliers long")
)
q("h40_salted_join", "SELECT l_orderkey, l_linenumber, l_partkey, o_custkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey")(
    lambda t: rel.salted_join(t("lineitem").select(c("l_orderkey").alias("k"), "l_linenumber", "l_partkey"), t("orders").select(c("o_orderkey").alias("k"), "o_custkey"), "k", 4).withColumnRenamed("k", "l_orderkey")
)


@query("h39_sql_location_search", fill("SELECT qid, oid FROM {query_point} q JOIN {poi} o ON q.noun = o.noun AND q.adj = o.adj QUALIFY row_number() OVER (PARTITION BY qid ORDER BY (q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py), oid) = 1"))
def h39(spark, sf):
    fn.register_all(spark, nq_queries=frame(spark, sf, "query_point"), nq_objects=frame(spark, sf, "poi"))
    return spark.sql("""SELECT qid, min(struct((q.px - o.px) * (q.px - o.px) + (q.py - o.py) * (q.py - o.py) AS d2, oid)).oid AS oid
        FROM nq_queries q JOIN nq_objects o ON o.noun = q.noun AND o.adj = q.adj GROUP BY qid""")
