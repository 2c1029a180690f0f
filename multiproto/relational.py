"""Relational, text, set, window, aggregate and I/O operators around the methods, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .functions import vectors
from .sources.tables import read, shared_folder, table, write

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def r(c, n: int = 4):
    c = F.col(c) if isinstance(c, str) else c
    return F.round(c, n)


def _scan(name: str, cols: list[str], sql_cols: str) -> None:
    def f(spark: SparkSession, sf: str) -> DataFrame:
        return table(spark, sf, name, cols)

    query(f"scan_{name}", f"SELECT {sql_cols} FROM {name}")(f)


for _name, _cols in {
    "region": "r_regionkey r_name", "nation": "n_nationkey n_name n_regionkey", "customer": "c_custkey c_mktsegment c_nationkey", "supplier": "s_suppkey s_nationkey", "part": "p_partkey p_brand p_size",
    "orders": "o_orderkey o_orderstatus o_orderpriority", "lineitem": "l_orderkey l_linenumber l_returnflag", "events": "event_id user_id event_type", "documents": "doc_id lang source n_chars",
    "pages": "page_id url", "benchmark": "item_id text", "labels": "doc_id quality toxic", "conversations": "conv_id turn role",
}.items():
    _scan(_name, _cols.split(), ", ".join(_cols.split()))


@query("scan_embeddings", "SELECT vec_id AS id, CAST(generate_subscripts(embedding, 1) - 1 AS INTEGER) AS k, CAST(unnest(embedding) AS DOUBLE) AS v FROM embeddings")
def _(spark, sf):
    return table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.posexplode("embedding").alias("k", "v")).withColumn("v", F.col("v").cast("double"))


@query("op_filter_pushdown", "SELECT l_orderkey, l_linenumber, l_quantity FROM lineitem WHERE l_shipdate >= TIMESTAMP '1997-01-01' AND l_shipdate < TIMESTAMP '1998-01-01' AND l_quantity < 10")
def _(spark, sf):
    return table(spark, sf, "lineitem").filter((F.col("l_shipdate") >= F.lit("1997-01-01")) & (F.col("l_shipdate") < F.lit("1998-01-01")) & (F.col("l_quantity") < 10)).select("l_orderkey", "l_linenumber", "l_quantity")


@query("op_project_exprs", "SELECT l_orderkey, l_linenumber, round(l_extendedprice * (1 - l_discount), 5) AS net, round(l_extendedprice * (1 - l_discount) * (1 + l_tax), 7) AS gross FROM lineitem")
def _(spark, sf):
    net = F.col("l_extendedprice") * (1 - F.col("l_discount"))
    return table(spark, sf, "lineitem").select("l_orderkey", "l_linenumber", r(net, 5).alias("net"), r(net * (1 + F.col("l_tax")), 7).alias("gross"))


@query("op_case_null", "SELECT o_orderkey, coalesce(n, 0) AS lines, nullif(o_orderstatus, 'P') AS status, CASE WHEN n IS NULL THEN 'none' WHEN n > 4 THEN 'many' ELSE 'few' END AS size FROM orders LEFT JOIN (SELECT l_orderkey, count(*) AS n FROM lineitem GROUP BY 1) ON o_orderkey = l_orderkey")
def _(spark, sf):
    n = table(spark, sf, "lineitem", ["l_orderkey"]).groupBy("l_orderkey").agg(F.count("*").alias("n"))
    j = table(spark, sf, "orders").join(n, F.col("o_orderkey") == F.col("l_orderkey"), "left")
    return j.select("o_orderkey", F.coalesce("n", F.lit(0)).alias("lines"), F.nullif("o_orderstatus", F.lit("P")).alias("status"), F.when(F.col("n").isNull(), "none").when(F.col("n") > 4, "many").otherwise("few").alias("size"))


@query("op_join_broadcast", "SELECT c_custkey, n_name, r_name FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey")
def _(spark, sf):
    n, g = table(spark, sf, "nation"), table(spark, sf, "region")  # 25 and 5 rows by definition
    return table(spark, sf, "customer").join(F.broadcast(n), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(g), F.col("n_regionkey") == F.col("r_regionkey")).select("c_custkey", "n_name", "r_name")


_ORDER_LINES = "SELECT o_orderkey, count(*) AS lines, round(sum(l_quantity), 2) AS qty FROM orders JOIN lineitem ON o_orderkey = l_orderkey GROUP BY 1"


def _order_lines(hint: str):
    def f(spark, sf):
        j = table(spark, sf, "orders", ["o_orderkey"]).hint(hint).join(table(spark, sf, "lineitem", ["l_orderkey", "l_quantity"]), F.col("o_orderkey") == F.col("l_orderkey"))
        return j.groupBy("o_orderkey").agg(F.count("*").alias("lines"), r(F.sum("l_quantity"), 2).alias("qty"))

    return f


query("op_join_shuffle_hash", _ORDER_LINES)(_order_lines("shuffle_hash"))
query("op_join_sort_merge", _ORDER_LINES)(_order_lines("merge"))


@query("op_join_left", "SELECT p_partkey, count(l_partkey) AS n FROM part LEFT JOIN lineitem ON p_partkey = l_partkey AND l_quantity > 45 GROUP BY 1")
def _(spark, sf):
    li = table(spark, sf, "lineitem", ["l_partkey", "l_quantity"]).filter("l_quantity > 45")
    return table(spark, sf, "part", ["p_partkey"]).join(li, F.col("p_partkey") == F.col("l_partkey"), "left").groupBy("p_partkey").agg(F.count("l_partkey").alias("n"))


@query("op_join_right", "SELECT o_orderkey, min(l_linenumber) AS first_line FROM lineitem RIGHT JOIN orders ON l_orderkey = o_orderkey GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "lineitem", ["l_orderkey", "l_linenumber"]).join(table(spark, sf, "orders", ["o_orderkey"]), F.col("l_orderkey") == F.col("o_orderkey"), "right").groupBy("o_orderkey").agg(F.min("l_linenumber").alias("first_line"))


@query("op_join_full", "SELECT d.doc_id AS doc_id, l.doc_id AS labelled, quality FROM documents d FULL JOIN labels l ON d.doc_id = l.doc_id")
def _(spark, sf):
    d, lab = table(spark, sf, "documents", ["doc_id"]), table(spark, sf, "labels", ["doc_id", "quality"])
    return d.join(lab, d.doc_id == lab.doc_id, "full").select(d.doc_id, lab.doc_id.alias("labelled"), "quality")


@query("op_join_semi", "SELECT doc_id, lang FROM documents WHERE doc_id IN (SELECT doc_id FROM labels)")
def _(spark, sf):
    return table(spark, sf, "documents", ["doc_id", "lang"]).join(table(spark, sf, "labels", ["doc_id"]), "doc_id", "left_semi")


@query("op_join_anti", "SELECT doc_id, lang FROM documents WHERE doc_id NOT IN (SELECT doc_id FROM labels)")
def _(spark, sf):
    return table(spark, sf, "documents", ["doc_id", "lang"]).join(table(spark, sf, "labels", ["doc_id"]), "doc_id", "left_anti")


_SEEDS = "s AS (SELECT vec_id AS s_id, CAST(embedding AS DOUBLE[]) AS a FROM embeddings WHERE vec_id < 5), e AS (SELECT vec_id AS id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings)"


def _with_seeds(spark, sf):
    e = table(spark, sf, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding").cast("array<double>").alias("x"))
    return e, F.broadcast(e.filter("id < 5").select(F.col("id").alias("s_id"), F.col("x").alias("a")))


@query("op_join_cross_dist", f"WITH {_SEEDS} SELECT id, s_id, round(pow(list_distance(x, a), 2), 6) AS d FROM e, s")
def _(spark, sf):
    e, s = _with_seeds(spark, sf)  # a stated set of five
    return e.join(s).select("id", "s_id", r(vectors.sq_l2(F.col("x"), F.col("a")), 6).alias("d"))


@query("op_lateral_topk", f"WITH {_SEEDS}, d AS (SELECT id, s_id, pow(list_distance(x, a), 2) AS d FROM e, s), n AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY d, s_id) AS k FROM d) SELECT id, s_id, round(d, 6) AS d FROM n WHERE k <= 3")
def _(spark, sf):
    e, s = _with_seeds(spark, sf)
    near = s.select("s_id", vectors.sq_l2(F.col("x").outer(), F.col("a")).alias("d")).orderBy("d", "s_id").limit(3)
    return e.lateralJoin(near).select("id", "s_id", r("d", 6).alias("d"))


@query("op_join_interval", "SELECT a.event_id AS a, b.event_id AS b FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 30 MINUTE")
def _(spark, sf):
    # A half-hour bin and its successor turn the range condition into an equality, so no user's pairs are all formed.
    e = table(spark, sf, "events", ["event_id", "user_id", "ts"])
    binned = F.floor(F.unix_seconds(F.col("ts").cast("timestamp")) / 1800)
    a = e.select("user_id", F.col("event_id").alias("a"), F.col("ts").alias("ta"), F.explode(F.array(binned, binned + 1)).alias("bin"))
    b = e.select("user_id", F.col("event_id").alias("b"), F.col("ts").alias("tb"), binned.alias("bin"))
    return a.join(b, ["user_id", "bin"]).filter((F.col("tb") > F.col("ta")) & (F.col("tb") <= F.col("ta") + F.expr("INTERVAL 30 MINUTES"))).select("a", "b")


@query("op_join_asof", "SELECT e.event_id, (SELECT p.event_id FROM events p WHERE p.user_id = e.user_id AND p.event_type = 'purchase' AND (p.ts, p.event_id) < (e.ts, e.event_id) ORDER BY p.ts DESC, p.event_id DESC LIMIT 1) AS purchase FROM events e")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(Window.unboundedPreceding, -1)
    bought = F.when(F.col("event_type") == "purchase", F.col("event_id"))
    return table(spark, sf, "events").select("event_id", F.last(bought, ignorenulls=True).over(w).alias("purchase"))


@query("op_agg_partial", "SELECT l_returnflag, l_linestatus, count(*) AS n, round(sum(l_quantity), 2) AS s, round(avg(l_extendedprice), 4) AS a, min(l_quantity) AS lo, max(l_quantity) AS hi, round(stddev_samp(l_quantity), 4) AS sd, round(var_pop(l_quantity), 4) AS vp, round(corr(l_quantity, l_extendedprice), 4) AS co FROM lineitem GROUP BY 1, 2")
def _(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag", "l_linestatus").agg(F.count("*").alias("n"), r(F.sum("l_quantity"), 2).alias("s"), r(F.avg("l_extendedprice")).alias("a"), F.min("l_quantity").alias("lo"), F.max("l_quantity").alias("hi"), r(F.stddev_samp("l_quantity")).alias("sd"), r(F.var_pop("l_quantity")).alias("vp"), r(F.corr("l_quantity", "l_extendedprice")).alias("co"))


@query("op_agg_distinct", "SELECT event_type, count(DISTINCT user_id) AS users, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "events").groupBy("event_type").agg(F.count_distinct("user_id").alias("users"), F.count("*").alias("n"))


@query("op_agg_approx_distinct", "SELECT event_type, true AS within FROM events GROUP BY 1")
def _(spark, sf):
    a = table(spark, sf, "events").groupBy("event_type").agg(F.approx_count_distinct("user_id", 0.02).alias("a"), F.count_distinct("user_id").alias("e"))
    return a.select("event_type", (F.abs(F.col("a") - F.col("e")) <= 0.1 * F.col("e")).alias("within"))


_STAR = "SELECT r_name, n_name, c_mktsegment, round(sum(o_totalprice), 2) AS total, CAST(grouping(r_name) + grouping(n_name) + grouping(c_mktsegment) AS BIGINT) AS lev FROM orders JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY "


def _star(spark, sf):
    return (
        table(spark, sf, "orders", ["o_custkey", "o_totalprice"]).join(table(spark, sf, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"]), F.col("o_custkey") == F.col("c_custkey"))
        .join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).join(F.broadcast(table(spark, sf, "region")), F.col("n_regionkey") == F.col("r_regionkey"))
    )


def _levels(g):
    lev = sum((F.grouping(c).cast("long") for c in ("r_name", "n_name", "c_mktsegment")), F.lit(0).cast("long"))
    return g.agg(r(F.sum("o_totalprice"), 2).alias("total"), lev.alias("lev")).select("r_name", "n_name", "c_mktsegment", "total", "lev")


query("op_agg_rollup", _STAR + "ROLLUP (r_name, n_name, c_mktsegment)")(lambda s, d: _levels(_star(s, d).rollup("r_name", "n_name", "c_mktsegment")))
query("op_agg_cube", _STAR + "CUBE (r_name, n_name, c_mktsegment)")(lambda s, d: _levels(_star(s, d).cube("r_name", "n_name", "c_mktsegment")))
query("op_agg_grouping_sets", _STAR + "GROUPING SETS ((r_name, c_mktsegment), (n_name), ())")(lambda s, d: _levels(_star(s, d).groupingSets([["r_name", "c_mktsegment"], ["n_name"], []], "r_name", "n_name", "c_mktsegment")))


@query("op_agg_filter_clause", "SELECT user_id, count(*) FILTER (WHERE event_type = 'purchase') AS bought, count(*) FILTER (WHERE value > 50) AS big FROM events GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "events").groupBy("user_id").agg(F.count_if(F.col("event_type") == "purchase").alias("bought"), F.count_if(F.col("value") > 50).alias("big"))


@query("op_agg_percentile", "SELECT l_returnflag, round(quantile_cont(l_extendedprice, 0.25), 4) AS q1, round(quantile_cont(l_extendedprice, 0.5), 4) AS q2, round(quantile_cont(l_extendedprice, 0.75), 4) AS q3 FROM lineitem GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "lineitem").groupBy("l_returnflag").agg(*[r(F.percentile("l_extendedprice", q / 4)).alias(f"q{q}") for q in (1, 2, 3)])


@query("op_agg_min_by", "SELECT p_brand, arg_min(p_partkey, p_retailprice * 1000000 + p_partkey) AS cheapest FROM part GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "part").groupBy("p_brand").agg(F.min_by("p_partkey", F.col("p_retailprice") * 1000000 + F.col("p_partkey")).alias("cheapest"))


@query("op_agg_collect_sorted", "SELECT o_custkey, string_agg(o_orderpriority, ',' ORDER BY o_orderpriority) AS priorities FROM orders GROUP BY 1")
def _(spark, sf):
    return table(spark, sf, "orders").groupBy("o_custkey").agg(F.array_join(F.array_sort(F.collect_list("o_orderpriority")), ",").alias("priorities"))


_TYPES = "click error purchase signup view"


@query("op_pivot", "SELECT CAST(isodow(ts) - 1 AS INTEGER) AS wd, " + ", ".join(f"count(*) FILTER (WHERE event_type = '{t}') AS {t}_n" for t in _TYPES.split()) + " FROM events GROUP BY 1")
def _(spark, sf):
    p = table(spark, sf, "events").groupBy(F.weekday("ts").alias("wd")).pivot("event_type", _TYPES.split()).count()
    return p.select("wd", *[F.coalesce(F.col(t), F.lit(0)).alias(f"{t}_n") for t in _TYPES.split()])


@query("op_unpivot", "SELECT CAST(isodow(ts) - 1 AS INTEGER) AS wd, event_type AS kind, count(*) AS n FROM events WHERE event_type IN ('" + "', '".join(_TYPES.split()) + "') GROUP BY 1, 2")
def _(spark, sf):
    p = Q["op_pivot"](spark, sf)
    return p.unpivot("wd", [f"{t}_n" for t in _TYPES.split()], "kind", "n").filter("n > 0").withColumn("kind", F.regexp_replace("kind", "_n$", ""))


@query("op_win_rank", "SELECT doc_id, row_number() OVER w AS rn, rank() OVER v AS rk, dense_rank() OVER v AS dr, ntile(4) OVER w AS nt, round(percent_rank() OVER v, 6) AS pr, round(cume_dist() OVER v, 6) AS cd FROM documents WINDOW w AS (PARTITION BY lang ORDER BY n_chars, doc_id), v AS (PARTITION BY lang ORDER BY n_chars)")
def _(spark, sf):
    w, v = Window.partitionBy("lang").orderBy("n_chars", "doc_id"), Window.partitionBy("lang").orderBy("n_chars")
    return table(spark, sf, "documents", ["doc_id", "lang", "n_chars"]).select("doc_id", F.row_number().over(w).cast("long").alias("rn"), F.rank().over(v).cast("long").alias("rk"), F.dense_rank().over(v).cast("long").alias("dr"), F.ntile(4).over(w).cast("long").alias("nt"), r(F.percent_rank().over(v), 6).alias("pr"), r(F.cume_dist().over(v), 6).alias("cd"))


def _user():
    return Window.partitionBy("user_id").orderBy("ts", "event_id")


@query("op_win_lag_lead", "SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def _(spark, sf):
    return table(spark, sf, "events").select("event_id", F.lag("event_id").over(_user()).alias("before"), F.lead("event_id").over(_user()).alias("after"))


@query("op_win_rows", "SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS 2 PRECEDING), 4) AS mean3 FROM events")
def _(spark, sf):
    return table(spark, sf, "events").select("event_id", r(F.avg("value").over(_user().rowsBetween(-2, 0))).alias("mean3"))


@query("op_win_range", "SELECT event_id, round(sum(value) OVER (PARTITION BY user_id ORDER BY CAST(floor(epoch(ts)) AS BIGINT) RANGE BETWEEN 3600 PRECEDING AND CURRENT ROW), 4) AS hour_sum FROM events")
def _(spark, sf):
    w = Window.partitionBy("user_id").orderBy("sec").rangeBetween(-3600, 0)
    return table(spark, sf, "events").withColumn("sec", F.unix_seconds(F.col("ts").cast("timestamp"))).select("event_id", r(F.sum("value").over(w)).alias("hour_sum"))


@query("op_win_running", "SELECT o_orderkey, round(sum(o_totalprice) OVER (PARTITION BY o_custkey ORDER BY o_orderdate, o_orderkey), 2) AS running FROM orders")
def _(spark, sf):
    w = Window.partitionBy("o_custkey").orderBy("o_orderdate", "o_orderkey").rowsBetween(Window.unboundedPreceding, 0)
    return table(spark, sf, "orders").select("o_orderkey", r(F.sum("o_totalprice").over(w), 2).alias("running"))


_TOP = "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem ORDER BY l_extendedprice DESC, l_orderkey, l_linenumber, l_partkey LIMIT 50"
query("op_sort_topk", _TOP)(lambda s, d: table(s, d, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber", "l_partkey").limit(50).select("l_orderkey", "l_linenumber", "l_extendedprice"))
query("op_limit_offset", _TOP + " OFFSET 25")(lambda s, d: table(s, d, "lineitem").orderBy(F.desc("l_extendedprice"), "l_orderkey", "l_linenumber", "l_partkey").offset(25).limit(50).select("l_orderkey", "l_linenumber", "l_extendedprice"))


def _sets(op: str):
    def f(spark, sf):
        return getattr(table(spark, sf, "customer").select(F.col("c_nationkey").alias("nk")), op)(table(spark, sf, "supplier").select(F.col("s_nationkey").alias("nk")))

    return f


for _k, _op, _word in (("union", "unionAll", "UNION ALL"), ("intersect", "intersect", "INTERSECT"), ("except", "subtract", "EXCEPT"), ("intersect_all", "intersectAll", "INTERSECT ALL"), ("except_all", "exceptAll", "EXCEPT ALL")):
    query(f"op_{_k}", f"SELECT c_nationkey AS nk FROM customer {_word} SELECT s_nationkey AS nk FROM supplier")(_sets(_op))


@query("op_string", r"SELECT page_id, lower(url) AS u, CAST(length(html) AS INTEGER) AS n, substring(url, 1, 8) AS head, CAST(len(string_split(url, '/')) AS INTEGER) AS parts, CAST(length(regexp_replace(html, '<[^>]*>', '', 'g')) AS INTEGER) AS plain FROM pages")
def _(spark, sf):
    return table(spark, sf, "pages").select("page_id", F.lower("url").alias("u"), F.length("html").alias("n"), F.substring("url", 1, 8).alias("head"), F.size(F.split("url", "/")).alias("parts"), F.length(F.regexp_replace("html", "<[^>]*>", "")).alias("plain"))


@query("op_date", "SELECT o_orderkey, CAST(date_trunc('month', o_orderdate) AS DATE) AS m, CAST(date_diff('day', DATE '1995-01-01', CAST(o_orderdate AS DATE)) AS INTEGER) AS days, CAST(o_orderdate + INTERVAL 2 MONTH AS DATE) AS later, CAST(isodow(o_orderdate) - 1 AS INTEGER) AS wd FROM orders")
def _(spark, sf):
    return table(spark, sf, "orders").select("o_orderkey", F.trunc("o_orderdate", "month").alias("m"), F.date_diff("o_orderdate", F.lit("1995-01-01").cast("date")).alias("days"), F.add_months("o_orderdate", 2).alias("later"), F.weekday("o_orderdate").alias("wd"))


@query("op_math", "SELECT p_partkey, round(ln(p_retailprice), 6) AS l, round(sqrt(p_size), 6) AS s, round(pow(p_size, 1.5), 4) AS p, round(sin(p_partkey), 6) AS sn, p_partkey % 7 AS md, CAST(floor(p_retailprice / 10) AS BIGINT) AS f FROM part")
def _(spark, sf):
    return table(spark, sf, "part").select("p_partkey", r(F.log("p_retailprice"), 6).alias("l"), r(F.sqrt("p_size"), 6).alias("s"), r(F.pow("p_size", F.lit(1.5))).alias("p"), r(F.sin("p_partkey"), 6).alias("sn"), (F.col("p_partkey") % 7).alias("md"), F.floor(F.col("p_retailprice") / 10).alias("f"))


@query("op_array", "SELECT vec_id, round(list_inner_product(x, x), 6) AS nn, round(list_inner_product(x[1:8], x[9:16]), 6) AS d, CAST(len(list_filter(x, lambda v: v > 0)) AS INTEGER) AS pos, len(list_filter(x, lambda v: v > 0.4)) > 0 AS big FROM (SELECT vec_id, CAST(embedding AS DOUBLE[]) AS x FROM embeddings)")
def _(spark, sf):
    x = F.col("embedding").cast("array<double>")
    return table(spark, sf, "embeddings").select("vec_id", r(vectors.dot(x, x), 6).alias("nn"), r(vectors.dot(F.slice(x, 1, 8), F.slice(x, 9, 8)), 6).alias("d"), F.size(F.filter(x, lambda v: v > 0)).alias("pos"), F.exists(x, lambda v: v > 0.4).alias("big"))


@query("op_map", "SELECT user_id, string_agg(event_type || '=' || (2 * n)::VARCHAR, ',' ORDER BY event_type) AS twice FROM (SELECT user_id, event_type, count(*) AS n FROM events GROUP BY 1, 2) GROUP BY 1")
def _(spark, sf):
    n = table(spark, sf, "events").groupBy("user_id", "event_type").count()
    m = n.groupBy("user_id").agg(F.map_from_entries(F.collect_list(F.struct("event_type", "count"))).alias("m")).withColumn("m", F.transform_values("m", lambda k, v: v * 2))
    return m.select("user_id", F.array_join(F.array_sort(F.transform(F.map_entries("m"), lambda e: F.concat_ws("=", e["key"], e["value"].cast("string")))), ",").alias("twice"))


@query("op_json", "SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def _(spark, sf):
    return table(spark, sf, "events").select("event_id", F.from_json("props", "k INT")["k"].alias("k"))


@query("op_subquery_scalar", "SELECT l_orderkey, l_linenumber, l_extendedprice FROM lineitem WHERE l_extendedprice > (SELECT 1.5 * avg(l_extendedprice) FROM lineitem)")
def _(spark, sf):
    li = table(spark, sf, "lineitem")
    return li.filter(F.col("l_extendedprice") > li.agg(F.avg("l_extendedprice") * 1.5).scalar()).select("l_orderkey", "l_linenumber", "l_extendedprice")


@query("op_subquery_exists", "SELECT o_orderkey FROM orders o WHERE EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l_quantity > 48)")
def _(spark, sf):
    table(spark, sf, "orders").createOrReplaceTempView("mp_orders")
    table(spark, sf, "lineitem").createOrReplaceTempView("mp_lineitem")
    return spark.sql("SELECT o_orderkey FROM mp_orders o WHERE EXISTS (SELECT 1 FROM mp_lineitem l WHERE l.l_orderkey = o.o_orderkey AND l_quantity > 48)")


@query("op_subquery_in", "SELECT o_orderkey FROM orders WHERE o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal < 0)")
def _(spark, sf):
    table(spark, sf, "orders").createOrReplaceTempView("mp_orders")
    table(spark, sf, "customer").createOrReplaceTempView("mp_customer")
    return spark.sql("SELECT o_orderkey FROM mp_orders WHERE o_custkey IN (SELECT c_custkey FROM mp_customer WHERE c_acctbal < 0)")


@query("op_recursive", "WITH RECURSIVE t AS (SELECT n_nationkey AS root, n_nationkey AS nk FROM nation WHERE n_nationkey < 3 UNION SELECT root, nk + 5 FROM t WHERE nk + 5 < 25) SELECT root, nk FROM t")
def _(spark, sf):
    table(spark, sf, "nation").createOrReplaceTempView("mp_nation")
    return spark.sql("WITH RECURSIVE t AS (SELECT n_nationkey AS root, n_nationkey AS nk FROM mp_nation WHERE n_nationkey < 3 UNION ALL SELECT root, nk + 5 FROM t WHERE nk + 5 < 25) SELECT root, nk FROM t")


@query("op_udf_arrow", "SELECT vec_id, round(sqrt(list_inner_product(CAST(embedding AS DOUBLE[]), CAST(embedding AS DOUBLE[]))), 6) AS nrm FROM embeddings")
def _(spark, sf):
    return table(spark, sf, "embeddings").select("vec_id", r(vectors.norm_udf(F.col("embedding").cast("array<double>")), 6).alias("nrm"))


@query("op_udaf_vec_mean", "SELECT label, CAST(k AS INTEGER) AS k, round(avg(v), 6) AS v FROM (SELECT label, unnest(CAST(embedding AS DOUBLE[])) AS v, generate_subscripts(embedding, 1) - 1 AS k FROM embeddings) GROUP BY 1, 2")
def _(spark, sf):
    m = table(spark, sf, "embeddings").groupBy("label").agg(vectors.vec_mean(F.col("embedding").cast("array<double>")).alias("m"))
    return m.select("label", F.posexplode("m").alias("k", "v")).withColumn("v", r("v", 6))


@query("op_udtf_edges", "SELECT i, j, round(CAST(sum(v) AS DOUBLE), 6) AS g FROM (SELECT CAST(p_size % 3 AS INTEGER) AS i, CAST(3 + p_size % 5 AS INTEGER) AS j, 0.24 AS v FROM part UNION ALL SELECT CAST(p_size % 3 AS INTEGER), CAST(p_size % 3 AS INTEGER), 0.36 FROM part UNION ALL SELECT CAST(3 + p_size % 5 AS INTEGER), CAST(3 + p_size % 5 AS INTEGER), 0.16 FROM part) GROUP BY 1, 2")
def _(spark, sf):
    vectors.register(spark)
    table(spark, sf, "part").select(F.array(F.col("p_size") % 3, 3 + F.col("p_size") % 5).alias("protos"), F.array(F.lit(0.6), F.lit(0.4)).alias("weights")).createOrReplaceTempView("mp_links")
    return spark.sql("SELECT e.i, e.j, round(sum(e.v), 6) AS g FROM mp_links, LATERAL link_edges(protos, weights) e GROUP BY e.i, e.j")


@query("op_sample_hash", "SELECT doc_id FROM documents ORDER BY md5('42|' || doc_id::VARCHAR), doc_id LIMIT (SELECT count(*) // 10 FROM documents)")
def _(spark, sf):
    """The tenth of the smallest hashes: a histogram of their first digits bounds what must be sorted."""
    d = table(spark, sf, "documents", ["doc_id"]).withColumn("h", F.md5(F.concat(F.lit("42|"), F.col("doc_id").cast("string")))).withColumn("p", F.substring("h", 1, 4))
    bins = sorted(d.groupBy("p").count().collect())  # 65,536 at most
    left, edge = sum(b["count"] for b in bins) // 10, None
    for b in bins:
        if left <= b["count"]:
            edge = b["p"]
            break
        left -= b["count"]
    if edge is None:
        return d.select("doc_id").limit(0)
    return d.filter(F.col("p") < edge).select("doc_id").unionByName(d.filter(F.col("p") == edge).orderBy("h", "doc_id").limit(left).select("doc_id"))


def _roundtrip(fmt: str):
    def f(spark, sf):
        src, at = table(spark, sf, "nation"), f"{_folder(spark)}/{fmt}"
        write(src, fmt, at, "overwrite", **({"header": True} if fmt == "csv" else {}))
        return read(spark, fmt, at, "n_nationkey INT, n_name STRING, n_regionkey INT", **({"header": True} if fmt == "csv" else {}))

    return f


def _folder(spark) -> str:
    import uuid

    return f"{shared_folder(spark)}/io-{uuid.uuid4().hex}"


for _fmt in ("csv", "json", "orc", "parquet"):
    query(f"op_io_roundtrip_{_fmt}", "SELECT n_nationkey, n_name, n_regionkey FROM nation")(_roundtrip(_fmt))


@query("op_sql_text", "SELECT l_returnflag, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS rev FROM lineitem GROUP BY 1")
def _(spark, sf):
    table(spark, sf, "lineitem").createOrReplaceTempView("mp_lineitem")
    return spark.sql("SELECT l_returnflag, count(*) AS n, round(sum(l_extendedprice * (1 - l_discount)), 2) AS rev FROM mp_lineitem GROUP BY 1")


@query("op_join_theta_radius", "WITH n AS (SELECT count(*) AS n FROM part), p AS (SELECT p_partkey AS id, CASE WHEN p_partkey % 2 = 1 THEN 1 - cos(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((7919 * p_partkey) % 1000) / 1000.0 - 0.5) ELSE cos(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((7919 * p_partkey) % 1000) / 1000.0 - 0.5) END AS x, CASE WHEN p_partkey % 2 = 1 THEN 0.5 - sin(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((104729 * p_partkey) % 1000) / 1000.0 - 0.5) ELSE sin(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((104729 * p_partkey) % 1000) / 1000.0 - 0.5) END AS y FROM part, n) SELECT a.id, count(*) AS n FROM p a JOIN p b ON a.id <> b.id AND (a.x - b.x) * (a.x - b.x) + (a.y - b.y) * (a.y - b.y) <= 0.0025 GROUP BY 1")
def _(spark, sf):
    """Neighbours within a radius, by boxes: points are joined with those of the boxes in reach, and pairs are counted as they are found."""
    from .functions import features
    from .operators import near
    from .operators.points import LocalPoints

    pts = LocalPoints.collect(features.arcs(spark, sf))  # two numbers a point
    return near.spread(spark, near.Leaves(pts.x), near.count_rows, "id long, n long", 0.0025, pts.ids).filter("n > 0")
