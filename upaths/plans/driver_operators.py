"""Queries of the operators around the methods: one per row of the operator inventory."""

from __future__ import annotations

from pyspark.sql import functions as F

from upaths.functions import draws, pmf, udfs
from upaths.operators import relational as O
from upaths.sources.graphs import load

QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def keep(f):
        QUERIES[name] = f
        if sql:
            ORACLES[name] = sql
        return f

    return keep


def R(c, n: int = 4):
    return F.round(c, n)


CUST, ORD, SUPP, LINE, EV = "customer", "orders", "supplier", "lineitem", "events"


@query("op_scan_pruned", "SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity >= 49")
def _(s, d):
    return load(s, d, LINE, ["l_orderkey", "l_quantity"], F.col("l_quantity") >= 49)


@query("op_project", "SELECT c_custkey AS k, CASE WHEN c_acctbal < 0 THEN 'debt' ELSE 'fine' END AS state, coalesce(c_mktsegment, '-') AS seg FROM customer")
def _(s, d):
    return O.project(load(s, d, CUST), {"k": F.col("c_custkey"), "state": F.when(F.col("c_acctbal") < 0, "debt").otherwise("fine"), "seg": F.coalesce("c_mktsegment", F.lit("-"))})


@query("op_where", "SELECT p_partkey FROM part WHERE p_size BETWEEN 5 AND 20 AND p_brand LIKE 'Brand%' AND p_type IS NOT NULL")
def _(s, d):
    return O.where(load(s, d, "part"), F.col("p_size").between(5, 20) & F.col("p_brand").like("Brand%") & F.col("p_type").isNotNull()).select("p_partkey")


@query("op_path_filter", "SELECT * FROM (VALUES ('0>1>2>7')) t(path)")
def _(s, d):
    rows = s.createDataFrame([("0>1>2>7",), ("0>5>6>7",), ("0>1>6>7",), ("0>1>2>3>8>7",)], "name string").select("name", pmf.parse_path(F.col("name")).alias("path"))
    return O.path_filter(rows, avoid=[5], via=[2, 7], max_hops=4, sub=[1, 2]).select(F.col("name").alias("path"))


def _join(how: str):
    c = lambda s, d: load(s, d, CUST).where("c_acctbal >= 0").select(F.col("c_custkey").alias("k"))
    o = lambda s, d: load(s, d, ORD).groupBy(F.col("o_custkey").alias("k")).agg(F.count(F.lit(1)).alias("n"))
    return lambda s, d: O.join(c(s, d), o(s, d), "k", how).select("k", F.coalesce("n", F.lit(0)).alias("n"))


for _how in ("inner", "left", "right", "full"):
    query(f"op_join_{_how}", f"""WITH c AS (SELECT c_custkey AS k FROM customer WHERE c_acctbal >= 0), o AS (SELECT o_custkey AS k, count(*) AS n FROM orders GROUP BY 1)
SELECT coalesce(c.k, o.k) AS k, coalesce(n, 0) AS n FROM c {_how} JOIN o ON c.k = o.k""")(_join(_how))

for _hint in ("broadcast", "merge", "shuffle_hash"):
    query(f"op_join_{_hint}", "SELECT n_name, count(*) AS n FROM supplier JOIN nation ON s_nationkey = n_nationkey GROUP BY n_name")(
        lambda s, d, h=_hint: O.join(load(s, d, SUPP), load(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey"), "inner", h).groupBy("n_name").agg(F.count(F.lit(1)).alias("n"))
    )


@query("op_theta_join", "SELECT a.n_nationkey AS a, b.n_nationkey AS b FROM nation a JOIN nation b ON a.n_nationkey + b.n_nationkey <= 6")
def _(s, d):
    a = load(s, d, "nation").select(F.col("n_nationkey").alias("a"))
    return O.theta_join(a, load(s, d, "nation").select(F.col("n_nationkey").alias("b")), F.col("a") + F.col("b") <= 6)


RANGES = "r AS (SELECT k, k * 1000 AS lo, k * 1000 + 800 AS hi FROM range(-1, 10) AS t(k))"


@query("op_range_join", f"WITH {RANGES} SELECT c_custkey AS k, CAST(r.k AS BIGINT) AS band FROM customer JOIN r ON r.lo <= c_acctbal AND c_acctbal < r.hi")
def _(s, d):
    r = s.range(-1, 10).select(F.lit(1).alias("one"), F.col("id").alias("band"), (F.col("id") * 1000).alias("lo"), (F.col("id") * 1000 + 800).alias("hi"))
    return O.range_join(load(s, d, CUST).withColumn("one", F.lit(1)), r, "one", "c_acctbal", "lo", "hi").select(F.col("c_custkey").alias("k"), "band")


@query("op_asof_join", """WITH v AS (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'view' GROUP BY ALL), c AS (SELECT event_id, user_id, ts FROM events WHERE event_type = 'click')
SELECT event_id, round((SELECT max_by(value, v.ts) FROM v WHERE v.user_id = c.user_id AND v.ts <= c.ts), 4) AS value FROM c""")
def _(s, d):
    ev = load(s, d, EV)
    v = ev.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("value").alias("value"))
    return O.asof_join(ev.where("event_type = 'click'").select("event_id", "user_id", "ts"), v, "user_id", "ts", "value").select("event_id", R("value").alias("value"))


@query("op_interval_join", """SELECT a.event_id AS a, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND epoch(b.ts) BETWEEN epoch(a.ts) AND epoch(a.ts) + 7200 GROUP BY 1""")
def _(s, d):
    ev = load(s, d, EV).select("event_id", "user_id", F.col("ts").cast("timestamp").cast("double").alias("t"))
    trips = ev.select("user_id", F.col("event_id").alias("a"), F.col("t").alias("lo"), (F.col("t") + 7200).alias("hi"))
    return O.interval_join(ev, trips, "user_id", "t", "lo", "hi", 7200).groupBy("a").agg(F.count(F.lit(1)).alias("n"))


@query("op_semi", "SELECT c_custkey FROM customer WHERE EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    o = load(s, d, ORD).where("o_totalprice > 300000").select(F.col("o_custkey").alias("c_custkey"))
    return O.semi(load(s, d, CUST, ["c_custkey"]), o, "c_custkey")


@query("op_anti", "SELECT c_custkey FROM customer WHERE NOT EXISTS (SELECT 1 FROM orders WHERE o_custkey = c_custkey AND o_totalprice > 300000)")
def _(s, d):
    o = load(s, d, ORD).where("o_totalprice > 300000").select(F.col("o_custkey").alias("c_custkey"))
    return O.anti(load(s, d, CUST, ["c_custkey"]), o, "c_custkey")


@query("op_lateral", "SELECT c_custkey, o_orderkey FROM (SELECT c_custkey, o_orderkey, row_number() OVER (PARTITION BY c_custkey ORDER BY o_totalprice, o_orderkey) AS r FROM customer JOIN orders ON o_custkey = c_custkey) WHERE r <= 2")
def _(s, d):
    return O.lateral_topk(load(s, d, CUST, ["c_custkey"]), load(s, d, ORD), ("c_custkey", "o_custkey"), 2, "o_totalprice", "o_orderkey").select("c_custkey", "o_orderkey")


@query("op_salted_join", "SELECT s_name, count(*) AS n FROM lineitem JOIN supplier ON l_suppkey = s_suppkey GROUP BY s_name")
def _(s, d):
    line = load(s, d, LINE, ["l_suppkey", "l_orderkey", "l_linenumber"]).withColumnRenamed("l_suppkey", "s_suppkey")
    return O.salted_join(line, load(s, d, SUPP, ["s_suppkey", "s_name"]), "s_suppkey", 8, ["l_orderkey", "l_linenumber"]).groupBy("s_name").agg(F.count(F.lit(1)).alias("n"))


@query("op_agg", "SELECT l_returnflag, count(*) AS n, CAST(sum(CAST(l_quantity AS BIGINT)) AS BIGINT) AS q, count(*) FILTER (WHERE l_discount > 0.05) AS cut, max_by(l_orderkey, l_extendedprice * 1000000 + l_orderkey) AS top, bool_and(l_tax >= 0) AS taxed FROM lineitem GROUP BY 1")
def _(s, d):
    return O.agg(load(s, d, LINE), ["l_returnflag"], {"n": F.count(F.lit(1)), "q": F.sum(F.col("l_quantity").cast("long")), "cut": F.count(F.when(F.col("l_discount") > 0.05, 1)), "top": F.max_by("l_orderkey", F.col("l_extendedprice") * 1000000 + F.col("l_orderkey")), "taxed": F.bool_and(F.col("l_tax") >= 0)})


@query("op_distinct", "SELECT l_linestatus, count(DISTINCT l_suppkey) AS ndv FROM lineitem GROUP BY 1")
def _(s, d):
    return O.ndv(load(s, d, LINE), ["l_linestatus"], "l_suppkey")


@query("op_ndv_approx")
def _(s, d):
    return O.ndv(load(s, d, LINE), ["l_linestatus"], "l_partkey", True)


@query("op_stats", "SELECT l_returnflag, count(l_quantity) AS n, round(avg(l_quantity), 4) AS mean, round(var_samp(l_quantity), 4) AS var, round(stddev_samp(l_quantity), 4) AS sd FROM lineitem GROUP BY 1")
def _(s, d):
    return O.weight_stats(load(s, d, LINE), ["l_returnflag"], "l_quantity").select("l_returnflag", "n", *[R(c).alias(c) for c in ("mean", "var", "sd")])


@query("op_percentile", "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.5), 2) AS med, round(quantile_cont(l_extendedprice, 0.9), 2) AS high FROM lineitem GROUP BY 1")
def _(s, d):
    q = O.weight_quantile(load(s, d, LINE), ["l_returnflag"], "l_extendedprice", [0.5, 0.9])
    return q.select("l_returnflag", R(F.get("qs", F.lit(0)), 2).alias("med"), R(F.get("qs", F.lit(1)), 2).alias("high"))


GEO = "SELECT r_name, n_name, s_suppkey, s_acctbal FROM supplier JOIN nation ON s_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey"


def _geo(s, d):
    return load(s, d, SUPP).join(load(s, d, "nation"), F.col("s_nationkey") == F.col("n_nationkey")).join(load(s, d, "region"), F.col("n_regionkey") == F.col("r_regionkey"))


def _n():
    return {"n": F.count(F.lit(1))}


@query("op_rollup", f"WITH g AS ({GEO}) SELECT r_name, n_name, count(*) AS n FROM g GROUP BY ROLLUP (r_name, n_name)")
def _(s, d):
    return O.rollup(_geo(s, d), ["r_name", "n_name"], _n())


@query("op_cube", f"WITH g AS ({GEO}) SELECT r_name, n_name, count(*) AS n FROM g GROUP BY CUBE (r_name, n_name)")
def _(s, d):
    return O.cube(_geo(s, d), ["r_name", "n_name"], _n())


@query("op_grouping_sets", f"WITH g AS ({GEO}) SELECT r_name, n_name, count(*) AS n FROM g GROUP BY GROUPING SETS ((r_name), (n_name), ())")
def _(s, d):
    return O.grouping_sets(_geo(s, d), [["r_name"], ["n_name"], []], ["r_name", "n_name"], _n())


@query("op_pivot", "SELECT l_returnflag, count(*) FILTER (WHERE l_linestatus = 'O') AS o, count(*) FILTER (WHERE l_linestatus = 'F') AS f FROM lineitem GROUP BY 1")
def _(s, d):
    return load(s, d, LINE).groupBy("l_returnflag").pivot("l_linestatus", ["O", "F"]).count().select("l_returnflag", F.coalesce("O", F.lit(0)).alias("o"), F.coalesce("F", F.lit(0)).alias("f"))


@query("op_joint_matrix", "SELECT * FROM (VALUES (CAST(0 AS INTEGER), CAST(0 AS INTEGER), 0.15), (0, 1, 0.15), (1, 0, 0.15), (1, 1, 0.15), (2, 0, 0.1), (2, 1, 0.1), (2, 2, 0.2)) t(s1, s2, p)")
def _(s, d):
    from upaths.sources.graphs import worked_example

    j = worked_example(s).joints.where("e1 = 1")
    return O.joint_long(O.joint_matrix(j, 3), 3).select("s1", "s2", "p")


@query("op_window_rank", """SELECT o_orderkey, row_number() OVER w AS row_number, rank() OVER w AS rank, dense_rank() OVER w AS dense_rank, round(percent_rank() OVER w, 6) AS percent_rank, round(cume_dist() OVER w, 6) AS cume_dist, ntile(4) OVER w AS ntile
FROM orders WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey)""")
def _(s, d):
    kinds = ["row_number", "rank", "dense_rank", "percent_rank", "cume_dist", "ntile"]
    r = O.rank_by(load(s, d, ORD), ["o_custkey"], ["o_totalprice", "o_orderkey"], kinds)
    return r.select("o_orderkey", *[(R(c, 6) if c in ("percent_rank", "cume_dist") else F.col(c)).alias(c) for c in kinds])


@query("op_window_analytic", """SELECT o_orderkey, lag(o_totalprice) OVER w AS before, lead(o_totalprice) OVER w AS after, first_value(o_totalprice) OVER f AS first, last_value(o_totalprice) OVER f AS last, nth_value(o_totalprice, 2) OVER f AS nth FROM orders
WINDOW w AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey), f AS (PARTITION BY o_custkey ORDER BY o_totalprice, o_orderkey ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)""")
def _(s, d):
    return O.steps_by(load(s, d, ORD), ["o_custkey"], ["o_totalprice", "o_orderkey"], "o_totalprice").select("o_orderkey", "before", "after", "first", "last", "nth")


for _kind, _frame in {"running": "ORDER BY l_linenumber ROWS BETWEEN UNBOUNDED PRECEDING AND CURRENT ROW", "back": "ORDER BY l_linenumber ROWS BETWEEN 2 PRECEDING AND CURRENT ROW", "range": "ORDER BY l_linenumber RANGE BETWEEN 2 PRECEDING AND CURRENT ROW", "full": ""}.items():
    query(f"op_window_{_kind}", f"WITH u AS (SELECT l_orderkey, l_linenumber, CAST(sum(l_quantity) AS BIGINT) AS q FROM lineitem GROUP BY ALL) SELECT l_orderkey, l_linenumber, CAST(sum(q) OVER (PARTITION BY l_orderkey {_frame}) AS BIGINT) AS agg FROM u")(
        lambda s, d, k=_kind: O.frame_agg(load(s, d, LINE).groupBy("l_orderkey", "l_linenumber").agg(F.sum("l_quantity").cast("long").alias("q")), ["l_orderkey"], "l_linenumber", "q", k).select("l_orderkey", "l_linenumber", "agg")
    )


@query("op_sort_limit", "SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20 OFFSET 5")
def _(s, d):
    return O.order(load(s, d, ORD), [F.desc("o_totalprice"), "o_orderkey"], 20, 5).select("o_orderkey")


@query("op_topk", "SELECT o_custkey, o_orderkey FROM (SELECT *, rank() OVER (PARTITION BY o_custkey ORDER BY o_totalprice DESC) AS r FROM orders) WHERE r <= 2")
def _(s, d):
    return O.topk(load(s, d, ORD), 2, [F.desc("o_totalprice")], ["o_custkey"], True).select("o_custkey", "o_orderkey")


for _kind, _op in {"union": "UNION", "union_all": "UNION ALL", "intersect": "INTERSECT", "intersect_all": "INTERSECT ALL", "except": "EXCEPT", "except_all": "EXCEPT ALL"}.items():
    query(f"op_{_kind}", f"SELECT CAST(floor(c_acctbal / 100) AS BIGINT) AS k FROM customer {_op} SELECT CAST(floor(s_acctbal / 100) AS BIGINT) FROM supplier")(
        lambda s, d, k=_kind: O.set_op(load(s, d, CUST).select(F.floor(F.col("c_acctbal") / 100).alias("k")), load(s, d, SUPP).select(F.floor(F.col("s_acctbal") / 100).alias("k")), k)
    )


@query("op_sample", f"SELECT c_custkey FROM customer WHERE {draws.sql_uniform(chr(40) + chr(39) + '42|' + chr(39) + ' || c_custkey)')} < 0.2")
def _(s, d):
    return O.sample_rows(load(s, d, CUST, ["c_custkey"]), 0.2, "c_custkey")


@query("op_string", "SELECT c_custkey, upper(substr(c_mktsegment, 1, 3)) || '-' || lpad(CAST(c_custkey AS VARCHAR), 6, '0') AS code, regexp_extract(c_name, '([0-9]+)', 1) AS digits FROM customer")
def _(s, d):
    return load(s, d, CUST).select("c_custkey", F.concat(F.upper(F.substring("c_mktsegment", 1, 3)), F.lit("-"), F.lpad(F.col("c_custkey").cast("string"), 6, "0")).alias("code"), F.regexp_extract("c_name", "([0-9]+)", 1).alias("digits"))


@query("op_date", "SELECT o_orderkey, year(o_orderdate) AS y, month(o_orderdate) AS m, CAST(isodow(o_orderdate) % 7 + 1 AS BIGINT) AS dow, date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE)) AS days FROM orders")
def _(s, d):
    t = F.col("o_orderdate")
    return load(s, d, ORD).select("o_orderkey", F.year(t).cast("long").alias("y"), F.month(t).cast("long").alias("m"), F.dayofweek(t).cast("long").alias("dow"), F.datediff(t, F.lit("1992-01-01")).cast("long").alias("days"))


@query("op_math", "SELECT c_custkey, round(ln(1 + abs(c_acctbal)), 6) AS l, round(sqrt(abs(c_acctbal)), 6) AS q, floor(c_acctbal) AS f, greatest(c_acctbal, 0) AS g FROM customer")
def _(s, d):
    b = F.col("c_acctbal")
    return load(s, d, CUST).select("c_custkey", R(F.log(1 + F.abs(b)), 6).alias("l"), R(F.sqrt(F.abs(b)), 6).alias("q"), F.floor(b).cast("double").alias("f"), F.greatest(b, F.lit(0.0)).alias("g"))


PMF = "WITH g AS (SELECT s_nationkey AS k, CAST(abs(s_acctbal) / 1000 AS BIGINT) AS x, count(*) AS n FROM supplier GROUP BY ALL), p AS (SELECT k, x, n / sum(n) OVER (PARTITION BY k) AS p FROM g)"


def _pmf(s, d):
    from upaths.sources.graphs import pmf_from_samples

    rows = load(s, d, SUPP).select(F.col("s_nationkey").alias("k"), F.round(F.abs("s_acctbal") / 1000).cast("long").alias("x"))
    return pmf_from_samples(rows, ["k"], "x").groupBy("k").agg(F.array_sort(F.collect_list(F.struct("x", "p"))).alias("pmf"))


@query("op_array_pmf", f"{PMF}, c AS (SELECT a.k, a.x + b.x AS x, a.p * b.p AS p FROM p a JOIN p b ON a.k = b.k) SELECT k, x, round(sum(p), 6) AS p FROM c GROUP BY ALL")
def _(s, d):
    return _pmf(s, d).select("k", F.explode(pmf.pmf_convolve(F.col("pmf"), F.col("pmf"))).alias("c")).select("k", "c.x", R("c.p", 6).alias("p"))


@query("op_array_stats", f"{PMF}, m AS (SELECT k, sum(x * p) AS mean FROM p GROUP BY k) SELECT p.k, round(max(mean), 6) AS mean, round(sum((x - mean) * (x - mean) * p), 6) AS var, round(coalesce(sum(p) FILTER (WHERE x <= 5), 0), 6) AS cdf FROM p JOIN m ON p.k = m.k GROUP BY p.k")
def _(s, d):
    x = F.col("pmf")
    return _pmf(s, d).select("k", R(pmf.pmf_mean(x), 6).alias("mean"), R(pmf.pmf_variance(x), 6).alias("var"), R(pmf.pmf_cdf(x, F.lit(5)), 6).alias("cdf"))


@query("op_map", f"{PMF} SELECT k, count(*) AS n, max(x) AS top FROM p GROUP BY k")
def _(s, d):
    m = pmf.pmf_map(F.col("pmf"))
    return _pmf(s, d).select("k", F.size(m).cast("long").alias("n"), F.array_max(F.map_keys(m)).alias("top"))


@query("op_json", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")
def _(s, d):
    return load(s, d, EV).select("event_id", F.get_json_object("props", "$.k").cast("long").alias("k"))


@query("op_hash_draw", f"SELECT c_custkey, round({draws.sql_uniform('CAST(c_custkey AS VARCHAR)')}, 6) AS u, {draws.sql_normal('CAST(c_custkey AS VARCHAR)')} AS z FROM customer")
def _(s, d):
    k = F.col("c_custkey").cast("string")
    return load(s, d, CUST).select("c_custkey", R(draws.uniform(k), 6).alias("u"), draws.normal(k).alias("z"))


@query("op_vector", "SELECT a.vec_id, round(sqrt(list_sum(list_transform(list_zip(a.embedding, b.embedding), lambda z: (z[1]::DOUBLE - z[2]) * (z[1]::DOUBLE - z[2])))), 5) AS dist FROM embeddings a JOIN embeddings b ON b.vec_id = 0")
def _(s, d):
    v = load(s, d, "embeddings", ["vec_id", "embedding"])
    one = v.where("vec_id = 0").select(F.col("embedding").alias("e0"))  # one row
    return v.crossJoin(F.broadcast(one)).select("vec_id", R(pmf.l2(F.col("embedding"), F.col("e0")), 5).alias("dist"))


@query("op_udf", f"{PMF}, c AS (SELECT a.k, a.x + b.x AS x, a.p * b.p AS p FROM p a JOIN p b ON a.k = b.k) SELECT k, round(coalesce(sum(p) FILTER (WHERE x <= 10), 0), 6) AS reach FROM c GROUP BY k")
def _(s, d):
    return _pmf(s, d).select("k", udfs.convolve("pmf", "pmf").alias("c")).select("k", R(udfs.reach("c", F.lit(10)), 6).alias("reach"))


@query("op_udaf", f"{PMF} SELECT k, round(sum(x * p), 6) AS mean FROM p GROUP BY k")
def _(s, d):
    rows = _pmf(s, d).select("k", F.explode("pmf").alias("c")).select("k", F.col("c.x").cast("double").alias("x"), "c.p")
    return rows.groupBy("k").agg(R(udfs.mixed_mean("x", "p"), 6).alias("mean"))


@query("op_udtf", f"{PMF} SELECT k, x, round(p, 6) AS p FROM p")
def _(s, d):
    udfs.register(s)
    _pmf(s, d).createOrReplaceTempView("upaths_pmfs")
    return s.sql("SELECT k, t.x AS x, round(t.p, 6) AS p FROM upaths_pmfs, LATERAL explode_pmf(pmf) t")


@query("op_recursive_sql", "SELECT path, reach FROM (VALUES ('0>1>4', 0.92), ('0>2>4', 0.8)) t(path, reach)")
def _(s, d):
    from upaths.plans.queries import threshold_sql
    from upaths.sources.graphs import worked_example

    O.register(s, worked_example(s, False), "fig")
    return s.sql(threshold_sql(0, 4, 55, 0.5, 5, "fig")).select("path", R("reach", 6).alias("reach"))


@query("op_explain")
def _(s, d):
    from upaths.plans.queries import choose
    from upaths.sources.graphs import worked_example

    return s.createDataFrame([(choose(worked_example(s)).text(),)], "plan string")
