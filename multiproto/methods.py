"""Queries of the clustering method's steps, variants, baselines, measures and experiments, with SQL twins."""

from __future__ import annotations

import math
import time
import uuid
import warnings
from concurrent.futures import ThreadPoolExecutor
from contextlib import ExitStack, contextmanager, suppress

import numpy as np
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .functions import features, measures, vectors
from .operators import baselines, blockeigen, engine, kernel, near, outliers, packed, projection, protograph, seeding
from .operators.kernel import State
from .operators.points import LocalPoints, SparkPoints, map_best, map_links, matrix, recenter, reduce_links, remove
from .plans import planner
from .sources import models
from .sources.tables import shared_folder, table

Q: dict = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


def r(c, n: int = 6):
    return F.round(F.col(c) if isinstance(c, str) else c, n)


# -- common SQL: arcs, prototypes (md5 order), distances, links ----------------------------------
_PTS = """
sz AS (SELECT count(*) AS n, CAST(floor(sqrt(count(*) * 2)) AS BIGINT) AS m FROM part),
pts AS (SELECT p_partkey AS id, CAST(p_partkey % 2 AS VARCHAR) AS t,
  CASE WHEN p_partkey % 2 = 1 THEN 1 - cos(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((7919 * p_partkey) % 1000) / 1000.0 - 0.5)
       ELSE cos(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((7919 * p_partkey) % 1000) / 1000.0 - 0.5) END AS x,
  CASE WHEN p_partkey % 2 = 1 THEN 0.5 - sin(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((104729 * p_partkey) % 1000) / 1000.0 - 0.5)
       ELSE sin(pi() * (p_partkey // 2 + 0.5) / (n // 2)) + 0.2 * (((104729 * p_partkey) % 1000) / 1000.0 - 0.5) END AS y
  FROM part, sz),
pr AS (SELECT id AS source_id, x AS a, y AS b, CAST(row_number() OVER (ORDER BY md5('42|' || id::VARCHAR), id) - 1 AS INTEGER) AS proto_id FROM pts QUALIFY proto_id < (SELECT m FROM sz)),
ds AS (SELECT id, proto_id, x, y, (x - a) * (x - a) + (y - b) * (y - b) AS d FROM pts, pr),
rk AS (SELECT *, CAST(row_number() OVER (PARTITION BY id ORDER BY d, proto_id) AS INTEGER) AS k FROM ds),
nx AS (SELECT id, max(CASE WHEN k = 6 THEN d END) AS dn, sum(CASE WHEN k <= 5 THEN d END) AS s FROM rk WHERE k <= 6 GROUP BY 1),
lk AS (SELECT rk.id, proto_id, x, y, d, k, CASE WHEN 5 * dn - s <= 1e-12 * dn THEN 0.2 ELSE (dn - d) / (5 * dn - s) END AS w FROM rk JOIN nx ON rk.id = nx.id WHERE k <= 5),
ms AS (SELECT proto_id, sum(w) AS mass FROM lk GROUP BY 1),
af AS (SELECT p.proto_id AS i, q.proto_id AS j, sum(p.w * q.w) AS v FROM lk p JOIN lk q ON p.id = q.id AND p.proto_id <= q.proto_id WHERE p.w > 1e-15 AND q.w > 1e-15 GROUP BY 1, 2),
ag AS (SELECT i, j, v / sqrt(a.mass * b.mass) AS g FROM af JOIN ms a ON i = a.proto_id JOIN ms b ON j = b.proto_id),
ed AS (SELECT i, j FROM ag UNION SELECT j, i FROM ag),
cm AS (SELECT i AS proto_id, min(j) AS component FROM (
  WITH RECURSIVE t(i, j) AS (SELECT i, j FROM ed UNION SELECT t.i, e.j FROM t JOIN ed e ON t.j = e.i) SELECT * FROM t) GROUP BY 1)
"""
_W = f"WITH {_PTS} "


def _protos(spark, sf: str) -> np.ndarray:
    p = features.arcs(spark, sf)
    m = math.isqrt(p.count() * 2)
    return matrix(seeding.uniform(p, m, 42).toArrow().column("x"))


def _links(spark, sf: str, prune: bool = False) -> tuple[DataFrame, np.ndarray]:
    a = _protos(spark, sf)
    state = State(a, projection.basis(a, 1) if prune else None)
    state.project()
    return map_links(features.arcs(spark, sf), state, 5, prune=prune), a


def _proto_frame(spark, a: np.ndarray) -> DataFrame:
    return spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(a)], "proto_id int, a array<double>")


@query("feat_arcs", _W + "SELECT id, 0 AS k, round(x, 6) AS v FROM pts UNION ALL SELECT id, 1 AS k, round(y, 6) FROM pts")
def _(spark, sf):
    return features.arcs(spark, sf).select("id", F.posexplode("x").alias("k", "v")).withColumn("v", r("v"))


@query("seed_uniform", _W + "SELECT proto_id, source_id FROM pr")
def _(spark, sf):
    p = features.arcs(spark, sf)
    top = seeding.uniform(p, math.isqrt(p.count() * 2), 42)  # m rows
    w = Window.orderBy(seeding.uniform_key(42, F.col("id")), "id")
    return top.select((F.row_number().over(w) - 1).alias("proto_id"), F.col("id").alias("source_id"))


@query("dist_pairs", _W + "SELECT id, proto_id, round(d, 6) AS d FROM ds")
def _(spark, sf):
    protos = F.broadcast(_proto_frame(spark, _protos(spark, sf)))  # floor(sqrt(2 n)) rows
    return features.arcs(spark, sf).join(protos).select("id", "proto_id", r(vectors.sq_l2(F.col("x"), F.col("a"))).alias("d"))


@query("nearest_protos", _W + "SELECT id, k, proto_id, round(d, 6) AS d FROM rk WHERE k <= 5")
def _(spark, sf):
    links, _ = _links(spark, sf)
    return links.select("id", F.posexplode(F.arrays_zip("protos", "dists")).alias("k", "z")).select("id", (F.col("k") + 1).alias("k"), F.col("z.protos").alias("proto_id"), r("z.dists").alias("d"))


_LW = _W + "SELECT id, proto_id, round(w, 6) AS w FROM lk WHERE w > 1e-9"


@query("link_weights", _LW)
def _(spark, sf):
    return protograph.long_links(_links(spark, sf)[0]).filter("w > 1e-9").withColumn("w", r("w"))


@query("links_pruned_equal", _LW)
def _(spark, sf):
    return protograph.long_links(_links(spark, sf, prune=True)[0]).filter("w > 1e-9").withColumn("w", r("w"))


@query("link_row_sum", "SELECT p_partkey AS id, 1.0::DOUBLE AS s FROM part")
def _(spark, sf):
    return _links(spark, sf)[0].select("id", r(F.aggregate("weights", F.lit(0.0), lambda a, v: a + v)).alias("s"))


@query("alpha_value", _W + "SELECT round(avg(2.5 * dn - s / 2), 6) AS alpha FROM nx")
def _(spark, sf):
    return _links(spark, sf)[0].agg(r(F.avg(2.5 * F.col("d_next") - F.col("d_sum") / 2)).alias("alpha"))


@query("proto_mass", _W + "SELECT proto_id, round(mass, 6) AS mass FROM ms")
def _(spark, sf):
    return protograph.masses(_links(spark, sf)[0]).withColumn("mass", r("mass"))


@query("scaled_links", _W + "SELECT id, lk.proto_id, round(w / sqrt(mass), 6) AS v FROM lk JOIN ms ON lk.proto_id = ms.proto_id WHERE w > 1e-9")
def _(spark, sf):
    links, _ = _links(spark, sf)
    return protograph.long_links(links).filter("w > 1e-9").join(protograph.masses(links), "proto_id").select("id", "proto_id", r(F.col("w") / F.sqrt("mass")).alias("v"))


@query("affinity_pairs", _W + "SELECT i, j, round(g, 6) AS g FROM ag")
def _(spark, sf):
    return protograph.affinity(_links(spark, sf)[0]).withColumn("g", r("g"))


@query("affinity_trace", _W + "SELECT round(sum(g), 6) AS trace FROM ag WHERE i = j")
def _(spark, sf):
    return protograph.affinity(_links(spark, sf)[0]).filter("i = j").agg(r(F.sum("g")).alias("trace"))


def _graph(spark, sf):
    pts = LocalPoints.collect(features.arcs(spark, sf))
    state = State(_protos(spark, sf))
    graph, _ = pts.links(state, 5, False, "bound", 0)
    return pts, state, graph, protograph.components(graph)


@query("proto_components", _W + "SELECT proto_id, component FROM cm")
def _(spark, sf):
    return protograph.component_table(protograph.affinity(_links(spark, sf)[0]))


@query("component_sizes", _W + "SELECT component, round(sum(mass), 4) AS size FROM cm JOIN ms ON cm.proto_id = ms.proto_id GROUP BY 1")
def _(spark, sf):
    _, _, g, comp = _graph(spark, sf)
    first = {int(c): int(np.flatnonzero(comp == c)[0]) for c in range(comp.max() + 1)}
    return spark.createDataFrame([(first[i], round(float(s), 4)) for i, s in enumerate(protograph.sizes(g.mass, comp))], "component int, size double")


@query("block_positions", _W + "SELECT proto_id, CAST(row_number() OVER (ORDER BY component, proto_id) - 1 AS INTEGER) AS pos FROM cm")
def _(spark, sf):
    _, _, g, comp = _graph(spark, sf)
    ids = np.concatenate([b.ids for b in protograph.blocks(g, comp)])
    return spark.createDataFrame([(int(i), p) for p, i in enumerate(ids)], "proto_id int, pos int")


@query("leading_pair_check", _W + ", fl AS (SELECT i, j, g FROM ag UNION ALL SELECT j, i, g FROM ag WHERE i <> j) SELECT i AS proto_id, round(abs(sum(g * sqrt(b.mass)) - max(sqrt(a.mass))), 6) AS gap FROM fl JOIN ms a ON i = a.proto_id JOIN ms b ON j = b.proto_id GROUP BY 1")
def _(spark, sf):
    _, _, g, comp = _graph(spark, sf)
    rows = []
    for b in protograph.blocks(g, comp):
        v = np.sqrt(g.mass[b.ids])
        rows += [(int(i), abs(round(float(x), 6))) for i, x in zip(b.ids, b.matrix @ v - v)]
    return spark.createDataFrame(rows, "proto_id int, gap double")


@query("eigen_bounds", _W + "SELECT component, round(least(1, sum(g) - 1), 6) AS bound FROM ag JOIN cm ON i = proto_id WHERE i = j GROUP BY 1")
def _(spark, sf):
    _, _, g, comp = _graph(spark, sf)
    return spark.createDataFrame([(int(b.ids[0]), round(blockeigen.bound(float(np.trace(b.matrix)), [1.0]), 6)) for b in protograph.blocks(g, comp)], "component int, bound double")


@query("head_distance", _W + ", szs AS (SELECT component AS sc, sum(mass) AS n FROM cm JOIN ms ON cm.proto_id = ms.proto_id GROUP BY 1), own AS (SELECT id, arg_min(component, k) AS c FROM lk JOIN cm ON lk.proto_id = cm.proto_id GROUP BY 1) SELECT id, cm.proto_id, round(CASE WHEN c = cm.component THEN 0 ELSE 0.5 * (1 / u.n + 1 / v.n) END, 6) AS h FROM own, cm, szs u, szs v WHERE u.sc = c AND v.sc = cm.component")
def _(spark, sf):
    """Links, graph and pairs stay in Spark: the pairs are as many as points times prototypes."""
    links, a = _links(spark, sf)
    g, _ = reduce_links(links, len(a), 5)
    comp = protograph.components(g)
    size = protograph.sizes(g.mass, comp)
    names = spark.createDataFrame([(i, int(c), float(size[c])) for i, c in enumerate(comp) if c >= 0], "proto_id int, c int, size double")
    groups = spark.createDataFrame([(i, float(v)) for i, v in enumerate(size)], "own int, own_size double")
    h = F.when(F.col("own") == F.col("c"), 0.0).otherwise(0.5 * (1 / F.col("own_size") + 1 / F.col("size")))
    heads = groups.crossJoin(F.broadcast(names)).select("own", "proto_id", r(h).alias("h"))  # components times prototypes
    best = F.element_at("protos", F.array_position("weights", F.array_max("weights")).cast("int"))
    own = links.select("id", best.alias("best")).join(F.broadcast(names.select(F.col("proto_id").alias("best"), F.col("c").alias("own"))), "best")
    return own.select("id", "own").repartition("id").join(F.broadcast(heads), "own").select("id", "proto_id", "h")


@query("lower_bound_valid", "SELECT 0::BIGINT AS violations, count(*) * (SELECT CAST(floor(sqrt(count(*) * 2)) AS BIGINT) FROM part) AS pairs FROM part")
def _(spark, sf):
    import pyarrow as pa

    a = _protos(spark, sf)
    b = projection.basis(a, 1)
    shared = spark.sparkContext.broadcast((a, b, *projection.project(a, b)))  # floor(sqrt(2 n)) rows

    def run(batches):
        a, b, ap, ar = shared.value
        for whole in batches:
            rows = max(1, near.PAIRS // len(a))
            x = matrix(whole.column(0))
            for lo in range(0, len(x), rows):
                p = x[lo : lo + rows]
                low = projection.lower_bound(*projection.project(p, b), ap, ar)
                exact = sum((p[:, k, None] - a[None, :, k]) ** 2 for k in range(a.shape[1]))
                yield pa.RecordBatch.from_arrays([pa.array([int((low > exact + 1e-9).sum())]), pa.array([low.size])], names=["v", "p"])

    found = features.arcs(spark, sf).select("x").mapInArrow(run, "v long, p long")
    return found.agg(F.coalesce(F.sum("v"), F.lit(0)).alias("violations"), F.coalesce(F.sum("p"), F.lit(0)).alias("pairs"))


@query("recenter", _W + "SELECT lk.proto_id, 0 AS k, round(sum(w * x) / sum(w), 6) AS v FROM lk GROUP BY 1 UNION ALL SELECT lk.proto_id, 1, round(sum(w * y) / sum(w), 6) FROM lk GROUP BY 1")
def _(spark, sf):
    return recenter(_links(spark, sf)[0], 2).select("proto_id", F.posexplode("a").alias("k", "v")).withColumn("v", r("v"))


@query("outlier_theta", _W + "SELECT round(avg(d), 6) AS theta FROM lk")
def _(spark, sf):
    return outliers.theta_frame(_links(spark, sf)[0]).withColumn("theta", r("theta"))


_OUT = _W + ", o AS (SELECT id, count(*) FILTER (WHERE d <= (SELECT avg(d) FROM lk)) < 2.5 AS outlier FROM lk GROUP BY 1) "


def _flags(spark, sf):
    links, _ = _links(spark, sf)
    return links.crossJoin(F.broadcast(outliers.theta_frame(links))).select("id", outliers.flag(F.col("theta"), 5).alias("outlier"))  # one row


query("outlier_flags", _OUT + "SELECT id, outlier FROM o")(_flags)
query("outlier_counts", _OUT + "SELECT outlier, count(*) AS n FROM o GROUP BY 1")(lambda s, d: _flags(s, d).groupBy("outlier").agg(F.count("*").alias("n")))


@query("seed_proportional", None)
def _(spark, sf):
    pts = LocalPoints.collect(features.arcs(spark, sf))
    s = seeding.proportional(pts.ids, pts.x, 8, 42, projection.basis(pts.sample(20, 42), 1), hashing="md5")
    return spark.createDataFrame([(k, int(pts.ids[i])) for k, i in enumerate(s.at)], "step int, id long")


def _race_sql(steps: int) -> str:
    u = "(CAST('0x' || substr(md5('42|{k}|' || id::VARCHAR), 1, 8) AS BIGINT) + 1) / 4294967297.0"
    out = f"WITH {_PTS}, s0 AS (SELECT id, x, y FROM pts ORDER BY -ln({u.format(k=0)}), id LIMIT 1), b0 AS (SELECT p.id, p.x, p.y, (p.x - s.x) * (p.x - s.x) + (p.y - s.y) * (p.y - s.y) AS best FROM pts p, s0 s)"
    for k in range(1, steps):
        out += f", s{k} AS (SELECT id, x, y FROM b{k - 1} WHERE best > 0 ORDER BY -ln({u.format(k=k)}) / best, id LIMIT 1), b{k} AS (SELECT p.id, p.x, p.y, least(best, (p.x - s.x) * (p.x - s.x) + (p.y - s.y) * (p.y - s.y)) AS best FROM b{k - 1} p, s{k} s)"
    return out + " " + " UNION ALL ".join(f"SELECT {k} AS step, id FROM s{k}" for k in range(steps))


SQL["seed_proportional"] = _race_sql(8)


@query("seed_race_draw", _race_sql(2).rsplit("SELECT 0 AS step", 1)[0] + "SELECT id FROM s1")
def _(spark, sf):
    """One draw of the race in DataFrame form."""
    p = features.arcs(spark, sf)
    u = seeding.u_column(42, 0, F.col("id"))
    first = p.agg(F.min_by(F.col("x"), F.struct(-F.log(u), F.col("id")))).first()[0]
    scored = p.withColumn("best", vectors.sq_l2(F.col("x"), F.array(*[F.lit(v) for v in first])))
    return seeding.draw(scored, 42, 1).select("id")


@query("seed_bound_saves", "SELECT unnest(range(8))::INTEGER AS step, true AS fewer")
def _(spark, sf):
    pts = LocalPoints.collect(features.arcs(spark, sf))
    a, b = (seeding.proportional(pts.ids, pts.x, 8, 42, projection.basis(pts.sample(20, 42), 1), bound=w) for w in (True, False))
    return spark.createDataFrame([(k, x <= y and a.at == b.at) for k, (x, y) in enumerate(zip(a.exact, b.exact))], "step int, fewer boolean")


@query("seed_adaptive")
def _(spark, sf):
    pts = LocalPoints.collect(features.arcs(spark, sf))
    s = seeding.proportional(pts.ids, pts.x, None, 42, projection.basis(pts.sample(20, 42), 1), least=3)
    return spark.createDataFrame([(k, int(pts.ids[i])) for k, i in enumerate(s.at)], "proto_id int, id long")


# -- features with SQL twins ---------------------------------------------------------------------
def _long(df: DataFrame, cols: list[str], digits: int = 8) -> DataFrame:
    return df.select("id", F.explode(F.array(*[F.struct(F.lit(i).alias("k"), F.round(F.col(c).cast("double"), digits).alias("v")) for i, c in enumerate(cols)])).alias("z")).select("id", "z.k", "z.v")


def _sql_long(with_: str, src: str, exprs: list[str], digits: int = 8) -> str:
    return with_ + " " + " UNION ALL ".join(f"SELECT id, {i} AS k, round(CAST({e} AS DOUBLE), {digits}) AS v FROM {src}" for i, e in enumerate(exprs))


_PROFILE = "WITH g AS (SELECT l_partkey, count(*) AS n, avg(l_quantity) AS q, stddev_pop(l_quantity) AS s, avg(l_extendedprice) AS e, avg(l_discount) AS d, avg(l_tax) AS t FROM lineitem GROUP BY 1), f AS (SELECT p_partkey AS id, p_size, p_retailprice, coalesce(n, 0) AS n, coalesce(q, 0) AS q, coalesce(s, 0) AS s, coalesce(e, 0) AS e, coalesce(d, 0) AS d, coalesce(t, 0) AS t FROM part LEFT JOIN g ON p_partkey = l_partkey)"
query("feat_part_profile", _sql_long(_PROFILE, "f", "p_size p_retailprice n q s e d t".split()))(lambda s, d: _long(features.part_profile(s, d), features.PART))

_ORD = "WITH g AS (SELECT l_orderkey, count(*) AS n, sum(l_quantity) AS qs, avg(l_quantity) AS q, stddev_pop(l_quantity) AS s, avg(l_discount) AS d, avg(l_tax) AS t, min(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS l1, avg(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS l2, max(date_diff('day', CAST(o_orderdate AS DATE), CAST(l_shipdate AS DATE))) AS l3 FROM lineitem JOIN orders ON l_orderkey = o_orderkey GROUP BY 1), f AS (SELECT o_orderkey AS id, o_totalprice, ln(1 + o_totalprice) AS lp, coalesce(n, 0) AS n, coalesce(qs, 0) AS qs, coalesce(q, 0) AS q, coalesce(s, 0) AS s, coalesce(d, 0) AS d, coalesce(t, 0) AS t, coalesce(l1, 0) AS l1, coalesce(l2, 0) AS l2, coalesce(l3, 0) AS l3, sin(2 * pi() * month(o_orderdate) / 12) AS si, cos(2 * pi() * month(o_orderdate) / 12) AS co, coalesce(c_acctbal, 0) AS b FROM orders LEFT JOIN g ON o_orderkey = l_orderkey LEFT JOIN customer ON o_custkey = c_custkey)"
query("feat_orders", _sql_long(_ORD, "f", "o_totalprice lp n qs q s d t l1 l2 l3 si co b".split()))(lambda s, d: _long(features.order_profile(s, d), features.ORDERS))

_EV = "WITH f AS (SELECT event_id AS id, value, CAST(json_extract(props, '$.k') AS DOUBLE) AS k, hour(ts) * 60 + minute(ts) AS mi, CAST(day(ts) AS DOUBLE) AS dy, count(*) OVER u AS n, avg(value) OVER u AS a, stddev_pop(value) OVER u AS sd, min(value) OVER u AS lo, max(value) OVER u AS hi, coalesce(lag(value) OVER o, 0) AS pv, avg(value) OVER (o ROWS 2 PRECEDING) AS m3, max(value) OVER (o ROWS 2 PRECEDING) AS x3, percent_rank() OVER (PARTITION BY user_id ORDER BY value) AS pr FROM events WINDOW u AS (PARTITION BY user_id), o AS (PARTITION BY user_id ORDER BY ts, event_id))"
_EC = ["value", "k", "minute", "day", "u_n", "u_mean", "u_sd", "u_min", "u_max", "prev", "mean3", "max3", "rank"]
query("feat_events", _sql_long(_EV, "f", ["value", "k", "mi / 1440", "dy", "n", "a", "sd", "lo", "hi", "pv", "m3", "x3", "pr"]))(lambda s, d: _long(features.event_profile(s, d), _EC))

query("feat_standardize", "SELECT p_partkey AS id, round((p_size - (SELECT avg(p_size) FROM part)) / (SELECT stddev_pop(p_size) FROM part), 6) AS v FROM part")(lambda s, d: features.standardize(table(s, d, "part", ["p_partkey", "p_size"]), ["p_size"]).select(F.col("p_partkey").alias("id"), r("p_size").alias("v")))
query("feat_minmax", "SELECT p_partkey AS id, round((p_retailprice - (SELECT min(p_retailprice) FROM part)) / (SELECT max(p_retailprice) - min(p_retailprice) FROM part), 6) AS v FROM part")(lambda s, d: features.minmax(table(s, d, "part", ["p_partkey", "p_retailprice"]), ["p_retailprice"]).select(F.col("p_partkey").alias("id"), r("p_retailprice").alias("v")))
query("feat_unit_norm", "SELECT p_partkey AS id, round(p_size / sqrt(p_size * p_size + p_retailprice * p_retailprice), 6) AS v FROM part")(lambda s, d: table(s, d, "part").select(F.col("p_partkey").alias("id"), r(features.unit(F.array(F.col("p_size").cast("double"), F.col("p_retailprice")))[0]).alias("v")))
query("feat_onehot", "SELECT r_regionkey AS id, (r_regionkey = 1)::INTEGER::DOUBLE AS a, (r_regionkey = 3)::INTEGER::DOUBLE AS b FROM region")(lambda s, d: table(s, d, "region").select(F.col("r_regionkey").alias("id"), *[c.alias(n) for c, n in zip(features.one_hot(F.col("r_regionkey"), [1, 3]), "ab")]))
query("feat_json", "SELECT event_id AS id, CAST(json_extract(props, '$.k') AS DOUBLE) AS k FROM events")(lambda s, d: table(s, d, "events").select(F.col("event_id").alias("id"), F.get_json_object("props", "$.k").cast("double").alias("k")))
for _n, (_f, _k) in features.WORKLOADS.items():
    query(f"points_{_n}")(lambda s, d, f=_f: f(s, d))

# -- measures ------------------------------------------------------------------------------------
_LAB = "WITH l AS (SELECT doc_id, lang AS truth, (n_chars % 7)::VARCHAR AS pred FROM documents), t AS (SELECT truth, pred, count(*) AS c FROM l GROUP BY 1, 2), a AS (SELECT truth, sum(c) AS ct FROM t GROUP BY 1), b AS (SELECT pred, sum(c) AS cp FROM t GROUP BY 1), n AS (SELECT sum(c) AS n FROM t), mi AS (SELECT sum(c / n * ln(c * n / (ct * cp))) AS mi FROM t JOIN a USING (truth) JOIN b USING (pred), n), h AS (SELECT (SELECT -sum(ct / n * ln(ct / n)) FROM a, n) AS ht, (SELECT -sum(cp / n * ln(cp / n)) FROM b, n) AS hp) "


def _labels(spark, sf):
    return table(spark, sf, "documents", ["doc_id", "lang", "n_chars"]).select("doc_id", F.col("lang").alias("truth"), (F.col("n_chars") % 7).cast("string").alias("pred"))


query("contingency_cube", _LAB + "SELECT truth, pred, count(*) AS cnt FROM l GROUP BY CUBE (truth, pred)")(lambda s, d: measures.contingency(_labels(s, d), "truth", "pred"))
query("nmi_value", _LAB + "SELECT round(mi / ((ht + hp) / 2), 6) AS nmi FROM mi, h")(lambda s, d: measures.nmi(_labels(s, d), "truth", "pred").withColumn("nmi", r("nmi")))


@query("nmi_norms", _LAB + "SELECT 'geometric' AS norm, round(mi / sqrt(ht * hp), 6) AS nmi FROM mi, h UNION ALL SELECT 'max', round(mi / greatest(ht, hp), 6) FROM mi, h UNION ALL SELECT 'min', round(mi / least(ht, hp), 6) FROM mi, h")
def _(spark, sf):
    a, b, c = (measures.nmi(_labels(spark, sf), "truth", "pred", n).select(F.lit(n).alias("norm"), r("nmi").alias("nmi")) for n in ("geometric", "max", "min"))
    return a.unionByName(b).unionByName(c)


query("purity_value", _LAB + "SELECT round(CAST(sum(m) AS DOUBLE) / (SELECT n FROM n), 6) AS purity FROM (SELECT pred, max(c) AS m FROM t GROUP BY 1)")(lambda s, d: measures.purity(_labels(s, d), "truth", "pred").withColumn("purity", r("purity")))
query("purity_macro", _LAB + "SELECT round(avg(m / cp), 6) AS purity FROM (SELECT pred, max(c) AS m, sum(c) AS cp FROM t GROUP BY 1)")(lambda s, d: measures.purity(_labels(s, d), "truth", "pred", "macro").withColumn("purity", r("purity")))
query("inverse_purity", _LAB + "SELECT round(CAST(sum(m) AS DOUBLE) / (SELECT n FROM n), 6) AS purity FROM (SELECT truth, max(c) AS m FROM t GROUP BY 1)")(lambda s, d: measures.purity(_labels(s, d), "truth", "pred", "inverse").withColumn("purity", r("purity")))
query("ari_value", _LAB + ", v AS (SELECT (SELECT sum(c * (c - 1) / 2.0) FROM t) AS s, (SELECT sum(ct * (ct - 1) / 2.0) FROM a) AS x, (SELECT sum(cp * (cp - 1) / 2.0) FROM b) AS y, (SELECT n * (n - 1) / 2.0 FROM n) AS z) SELECT round((s - x * y / z) / ((x + y) / 2 - x * y / z), 6) AS ari FROM v")(lambda s, d: measures.ari(_labels(s, d), "truth", "pred").withColumn("ari", r("ari")))
query("singleton_outliers", "SELECT doc_id AS id, CASE WHEN n_chars % 5 = 0 THEN -doc_id - 1 ELSE n_chars % 5 END AS cluster FROM documents")(lambda s, d: measures.singletons(table(s, d, "documents").select(F.col("doc_id").alias("id"), F.when(F.col("n_chars") % 5 == 0, -1).otherwise(F.col("n_chars") % 5).alias("cluster"))))

# -- parts of baselines --------------------------------------------------------------------------
_KM = "WITH " + _PTS + ", c0 AS (SELECT proto_id AS c, a, b FROM pr WHERE proto_id < 4)" + "".join(f", k{i} AS (SELECT id, x, y, arg_min(c, (x - a) * (x - a) + (y - b) * (y - b)) AS c FROM pts, c{i - 1} GROUP BY 1, 2, 3), c{i} AS (SELECT c, avg(x) AS a, avg(y) AS b FROM k{i} GROUP BY 1)" for i in (1, 2, 3)) + " SELECT c AS cluster, round(a, 6) AS a, round(b, 6) AS b FROM c3"


@query("kmeans_3_rounds", _KM)
def _(spark, sf):
    from .operators.points import map_best

    p, a = features.arcs(spark, sf), _protos(spark, sf)[:4]
    for _ in range(3):
        rows = map_best(p, a).groupBy("who").agg(*[F.avg(F.col("x")[k]).alias(f"m{k}") for k in range(2)]).collect()  # four rows
        a = np.array([[q.m0, q.m1] for q in sorted(rows)])
    return spark.createDataFrame([(i, round(float(v[0]), 6), round(float(v[1]), 6)) for i, v in enumerate(a)], "cluster int, a double, b double")


_NN = _W + ", pd AS (SELECT p.id AS id, (p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y) AS d FROM pts p, pts q), kk AS (SELECT id, d, row_number() OVER (PARTITION BY id ORDER BY d) AS k FROM pd), rd AS (SELECT median(sqrt(d)) AS eps FROM kk WHERE k = 4) "


def _arc_leaves(spark, sf) -> tuple[np.ndarray, near.Leaves]:
    pts = LocalPoints.collect(features.arcs(spark, sf))  # two numbers a point
    return pts.ids, near.Leaves(pts.x)


def _reach(spark, leaves: near.Leaves, k: int) -> tuple[np.ndarray, np.ndarray]:
    """The k closest other points of each point by position, and their squared distances."""
    t = near.spread(spark, leaves, near.reach_rows, "at long, near array<long>, d array<double>", k).toArrow()
    order = np.argsort(np.asarray(t.column("at")))
    return matrix(t.column("near")).astype(np.int64)[order], matrix(t.column("d"))[order]


def _radius(d: np.ndarray) -> float:
    return float(np.median(np.sqrt(d[:, -1])))


@query("dbscan_radius", _NN + "SELECT round(eps, 6) AS eps FROM rd")
def _(spark, sf):
    _, d = _reach(spark, _arc_leaves(spark, sf)[1], 3)  # four with the point itself
    return spark.createDataFrame([(round(_radius(d), 6),)], "eps double")


@query("knn_graph_protos", _W + ", pp AS (SELECT p.proto_id AS i, q.proto_id AS j, (p.a - q.a) * (p.a - q.a) + (p.b - q.b) * (p.b - q.b) AS d FROM pr p JOIN pr q ON p.proto_id <> q.proto_id) SELECT i, j FROM pp QUALIFY row_number() OVER (PARTITION BY i ORDER BY d, j) <= 5")
def _(spark, sf):
    p = _proto_frame(spark, _protos(spark, sf))
    d = p.select(F.col("proto_id").alias("i"), F.col("a").alias("x")).join(F.broadcast(p), F.col("i") != F.col("proto_id")).select("i", F.col("proto_id").alias("j"), vectors.sq_l2(F.col("x"), F.col("a")).alias("d"))
    return d.withColumn("k", F.row_number().over(Window.partitionBy("i").orderBy("d", "j"))).filter("k <= 5").select("i", "j")


# -- fits ----------------------------------------------------------------------------------------
def _fit(spark, sf: str, name: str, method: str, **options) -> tuple:
    """A fit of a workload's points where the planner puts them, with its labels and seconds."""
    p, n, d = _workload(spark, sf, name)
    k = features.WORKLOADS[name][1]
    if planner.choose_place(n, d) == "local":
        return _fit_local(_arrays(p), k, method, options)
    with _packed(spark, p, n, d) as pts:
        return _fit_spark(pts, p, k, method, options)


def _workload(spark, sf: str, name: str) -> tuple[DataFrame, int, int]:
    p = features.WORKLOADS[name][0](spark, sf)
    return p, p.count(), len(p.first()["x"])


def _arrays(p: DataFrame) -> tuple:
    """ids, vectors and labels in order of ids."""
    rows = p.select(F.col("id").cast("long").alias("id"), "x", "label").toArrow()
    ids, x, lab = np.asarray(rows.column("id")), matrix(rows.column("x")), np.array(rows.column("label").to_pylist())
    order = np.argsort(ids, kind="stable")
    return ids[order], x[order], lab[order]


def _fit_local(arrays: tuple, k: int, method: str, options: dict) -> tuple:
    ids, x, truth = arrays
    t = time.perf_counter()
    res = baselines.METHODS[method](LocalPoints(ids, x), k, **options)
    return res, truth, time.perf_counter() - t


@contextmanager
def _packed(spark, p: DataFrame, n: int, d: int):
    """The points packed in the shared folder, until they are no longer wanted."""
    folder = f"{shared_folder(spark)}/grid-{uuid.uuid4().hex}"
    try:
        yield packed.from_frame(p.select("id", "x"), n, d, folder)
    finally:
        remove(spark, folder)


def _fit_spark(pts: packed.PackedPoints, p: DataFrame, k: int, method: str, options: dict) -> tuple:
    """A fit with the vectors in Spark; ids, labels and found clusters, a few numbers a point, come to the driver."""
    if method in _LOCAL_ONLY:
        raise baselines.TooLarge(f"{method}: {pts.n} points of {pts.d} entries are over the driver's bound")
    own = pts.afresh(f"{pts.folder}/{uuid.uuid4().hex}")
    t = time.perf_counter()
    res = baselines.METHODS[method](own, k, **options)
    sec = time.perf_counter() - t
    found, lab = res.frame.toArrow(), p.select(F.col("id").cast("long").alias("id"), "label").toArrow()  # two numbers and a label a point
    remove(pts.spark, own.folder)
    ids, named = np.asarray(found.column("id")), np.asarray(lab.column("id"))
    order = np.argsort(ids)
    res.ids, res.labels, res.frame = ids[order], np.asarray(found.column("cluster"))[order], None
    return res, np.array(lab.column("label").to_pylist())[np.argsort(named)], sec


#: Methods that hold their points on the driver.
_LOCAL_ONLY = ("knnmerge", "globalmerge", "dbscan", "kmeans")


def _deal(spark, sf: str, cells: list[tuple[str, str, dict]], row) -> list:
    """row(result, labels, seconds) of the fit of each cell (workload, method, options), None where a method's size guard refuses it.

    Fits whose points are within the driver's bound and a broadcast's are dealt to Spark's tasks, a core for each; the others run
    one after another where the planner puts them.
    """
    import pickle

    import pyarrow as pa
    from pyspark import inheritable_thread_target

    shared, rest, out = {}, [], [None] * len(cells)
    for name in dict.fromkeys(n for n, _, _ in cells):
        p, n, d = _workload(spark, sf, name)
        if planner.choose_place(n, d) == "local" and 8 * n * (d + 1) <= planner.BROADCAST_BYTES:
            ids, x, truth = _arrays(p)
            kinds, codes = np.unique(truth, return_inverse=True)
            shared[name] = n * d, spark.sparkContext.broadcast((ids, x, kinds, codes.astype(np.int32)))
        else:
            rest.append((name, p, n, d))
    held = {n: b for n, (_, b) in shared.items()}
    todo = sorted((i for i, c in enumerate(cells) if c[0] in shared), key=lambda i: -shared[cells[i][0]][0])

    def run(batches):
        for b in batches:
            for at in b.column(0).to_pylist():
                name, method, options = cells[todo[at]]
                ids, x, kinds, codes = held[name].value
                try:
                    got = row(*_fit_local((ids, x, kinds[codes]), features.WORKLOADS[name][1], method, options))
                except baselines.TooLarge:
                    got = None
                yield pa.RecordBatch.from_arrays([pa.array([todo[at]], pa.int32()), pa.array([pickle.dumps(got)], pa.binary())], names=["cell", "got"])

    with ThreadPoolExecutor(1) as pool:  # beside the fits that follow
        dealt = pool.submit(inheritable_thread_target(spark)(lambda: spark.range(0, len(todo), 1, len(todo)).mapInArrow(run, "cell int, got binary").toArrow())) if todo else None  # a row for each cell
        for name, p, n, d in rest:
            k, local = features.WORKLOADS[name][1], planner.choose_place(n, d) == "local"
            with ExitStack() as stack:
                points = _arrays(p) if local else stack.enter_context(_packed(spark, p, n, d))
                for i, (_, method, options) in enumerate(cells):
                    if cells[i][0] == name:
                        with suppress(baselines.TooLarge):
                            out[i] = row(*(_fit_local(points, k, method, options) if local else _fit_spark(points, p, k, method, options)))
        if dealt:
            t = dealt.result()
            for i, got in zip(t.column("cell").to_pylist(), t.column("got").to_pylist()):
                out[i] = pickle.loads(got)
    for b in held.values():
        b.unpersist()
    return out


def _labels_of(spark, sf, name, method, **o):
    res, _, _ = _fit(spark, sf, name, method, **o)
    return spark.createDataFrame(list(zip(res.ids.tolist(), res.labels.tolist())), "id long, cluster int")


def _table_fit(spark, sf, name):
    """id, cluster and the fit's flag (empty if it has converged), by the engine's own limits, where the planner puts the points."""
    f, k = features.WORKLOADS[name]
    res = engine.fit(f(spark, sf).select("id", "x"), k)
    with warnings.catch_warnings():
        warnings.simplefilter("ignore")  # the flag is a column
        return res.clusters(spark).withColumn("flag", F.lit(res.flag))


for _n in features.WORKLOADS:
    if _n != "arcs":
        query(f"fit_{_n}")(lambda s, d, n=_n: _table_fit(s, d, n))


def _recovered(method: str, **o):
    """label, n and whether each found group holds one arc only."""

    def f(spark, sf):
        res, truth, _ = _fit(spark, sf, "arcs", method, **o)
        rows = [(str(t), int((truth == t).sum()), len(set(res.labels[truth == t])) == 1) for t in sorted(set(truth))]
        return spark.createDataFrame(rows, "label string, n long, whole boolean")

    return f


_ARCS = "SELECT (p_partkey % 2)::VARCHAR AS label, count(*) AS n, true AS whole FROM part GROUP BY 1"
query("fit_arcs", _ARCS)(_recovered("block"))
query("fit_arcs_seeded", _ARCS)(_recovered("seeded"))
query("fit_arcs_adaptive", _ARCS)(_recovered("adaptive"))
query("fit_arcs_dense", _ARCS)(_recovered("dense"))
query("fit_arcs_knnmerge", _ARCS)(_recovered("knnmerge"))
for _m in ("outlier", "sketched", "globalmerge", "dbscan", "kmeans"):
    query(f"fit_arcs_{_m}")(lambda s, d, m=_m: _labels_of(s, d, "arcs", m))


@query("fit_arcs_spark", _ARCS)
def _(spark, sf):
    """The same fit with the points left in Spark: Arrow maps and one aggregation for each pass."""
    from .relational import _folder

    p = features.arcs(spark, sf)
    a = _protos(spark, sf)
    pts = SparkPoints(p.repartition(4, "id"), p.count(), 2, f"{_folder(spark)}/{uuid.uuid4().hex}")
    res = engine.fit(pts, 2, init=a)
    g = res.frame.join(p.select("id", "label"), "id").groupBy("label").agg(F.count("*").alias("n"), (F.count_distinct("cluster") == 1).alias("whole"))
    return g


for _m, _o in (("no_skip", {"skip": False}), ("no_bound", {"prune": False}), ("naive_eigen", {"eigen": "naive"})):

    @query(f"fit_part_{_m}", "SELECT true AS same")
    def _(spark, sf, o=_o):
        a, _, _ = _fit(spark, sf, "part", "block", prune=True)
        b, _, _ = _fit(spark, sf, "part", "block", **o)
        return spark.createDataFrame([(measures.same_partition_arrays(a.labels, b.labels),)], "same boolean")


@query("equal_block_dense", "SELECT true AS same")
def _(spark, sf):
    a, _, _ = _fit(spark, sf, "embeddings", "block", keep_partitions=True)
    b, _, _ = _fit(spark, sf, "embeddings", "dense", keep_partitions=True)
    same = len(a.partitions) == len(b.partitions) and all(measures.same_partition_arrays(x, y) for x, y in zip(a.partitions, b.partitions))
    return spark.createDataFrame([(same,)], "same boolean")


@query("spectral_skip_vs_literal", "SELECT true AS equal")
def _(spark, sf):
    pts, state, graph, _ = _graph(spark, sf)
    prev = pts.last.protos, pts.last.weights
    gaps = []
    for skip in (True, False):
        engine.spectral_step(state, graph, 6, 1e-10, "lapack", skip, 0)
        if skip:
            short = kernel.spectral_sq(state, prev, kernel.Counters())
            parts = protograph.blocks(graph, state.comp)
            pairs, _, _ = blockeigen.leading_pairs(parts, graph.mass, 6, 1e-10, "lapack")
            state.literal = blockeigen.literal_rows(pairs, parts, graph.mass)
            gaps.append(float(np.abs(short - kernel.spectral_sq(state, prev, kernel.Counters())).max()))
    return spark.createDataFrame([(max(gaps) < 1e-6,)], "equal boolean")


@query("assign_new", _ARCS)
def _(spark, sf):
    """New points (the arcs, shifted a little) get the cluster of a fitted model."""
    res, _, _ = _fit(spark, sf, "arcs", "block")
    p = features.arcs(spark, sf).withColumn("x", F.transform("x", lambda v: v + 0.001))
    return engine.assign(p.select("id", "x"), res).join(p.select("id", "label"), "id").groupBy("label").agg(F.count("*").alias("n"), (F.count_distinct("cluster") == 1).alias("whole"))


@query("model_reloaded", _ARCS)
def _(spark, sf):
    """The same by a model that was written and read back."""
    at = f"{shared_folder(spark)}/model-{uuid.uuid4().hex}"
    models.save(_fit(spark, sf, "arcs", "block")[0], spark, at)
    res = models.load(spark, at)
    remove(spark, at)
    p = features.arcs(spark, sf).withColumn("x", F.transform("x", lambda v: v + 0.001))
    return engine.assign(p.select("id", "x"), res).join(p.select("id", "label"), "id").groupBy("label").agg(F.count("*").alias("n"), (F.count_distinct("cluster") == 1).alias("whole"))


# -- experiments ---------------------------------------------------------------------------------
#: Workloads of the experiments, all to the engine's own limits: those that every method takes in about a minute, those that
#: all but the methods quadratic in the points take, and the larger one of the ablations (see README for what is left out).
_ALL, _MORE, _WIDE = ("arcs", "embeddings", "part"), ("arcs", "embeddings", "part", "documents"), ("arcs", "embeddings", "part", "documents", "events")


def _grid(spark, sf, names, methods, row, schema, guarded=True, **options):
    """A row for each workload and method. Where a method's size guard refuses the workload there are nulls if guarded, else it raises."""
    cells = [(n, m, {} if m in _LOCAL_ONLY else options) for n in names for m in methods]
    found = _deal(spark, sf, cells, row)
    if not guarded and None in found:
        raise baselines.TooLarge(", ".join(f"{m} of {n}" for (n, m, _), v in zip(cells, found) if v is None))
    return spark.createDataFrame([(n, m, *(v if v is not None else [None] * (len(schema.split(", ")) - 2))) for (n, m, _), v in zip(cells, found)], schema)


_FAST = ("block", "seeded", "adaptive", "outlier", "sketched", "knnmerge", "dbscan", "kmeans")
query("exp_time")(lambda s, d: _grid(s, d, _ALL, tuple(baselines.METHODS), lambda r_, t, sec: (float(sec), r_.flag), "workload string, method string, seconds double, flag string"))
query("exp_prototypes")(lambda s, d: _grid(s, d, _WIDE, ("block", "seeded", "adaptive", "outlier"), lambda r_, t, sec: (int(r_.params["m"]),), "workload string, method string, m int", max_outer=1, max_inner=1))
query("exp_outliers")(lambda s, d: _grid(s, d, _MORE, ("outlier", "dbscan"), lambda r_, t, sec: (int((r_.labels == -1).sum()), len(t)), "workload string, method string, outliers int, n int", max_outer=1, max_inner=1))
query("exp_quality")(lambda s, d: _grid(s, d, _MORE, _FAST, lambda r_, t, sec: (measures.nmi_arrays(t, measures.singletons_arrays(r_.ids, r_.labels)), measures.purity_arrays(t, measures.singletons_arrays(r_.ids, r_.labels)), r_.flag), "workload string, method string, nmi double, purity double, flag string"))


@query("exp_breakdown")
def _(spark, sf):
    def row(res, t, sec):
        total = lambda c: float(sum(x[c] or 0 for x in res.trace))
        return tuple(total(c) for c in ("ms_basis", "ms_seed", "ms_outlier", "ms_links", "ms_spectral", "ms_recenter"))

    return _grid(spark, sf, ("events",), ("block", "seeded", "adaptive", "outlier", "sketched", "dense"), row, "workload string, method string, ms_basis double, ms_seed double, ms_outlier double, ms_links double, ms_spectral double, ms_recenter double", guarded=False)


def _compare(spark, sf, option: dict, value):
    cells = [(n, "block", o) for n in _WIDE for o in ({"prune": True} if "prune" in option else {}, option)]
    found = _deal(spark, sf, cells, lambda res, t, sec: float(value(res, res.params["k"])))
    rows = [(n, x, y, measures.reduction(x, y)) for n, x, y in zip(_WIDE, found[::2], found[1::2])]
    return spark.createDataFrame(rows, "workload string, ours double, ablation double, saved double")


def _mean(values) -> float:
    v = [x for x in values if x is not None]
    return sum(v) / len(v) if v else 0.0


query("exp_eigen")(lambda s, d: _compare(s, d, {"eigen": "naive"}, lambda f, k: _mean(t["eigen_calls"] for t in f.trace if (t["ncomp"] or k) < k)))  # power-method calls
query("exp_skip")(lambda s, d: _compare(s, d, {"skip": False}, lambda f, k: sum((t["ms_links"] or 0) + (t["ms_spectral"] or 0) for t in f.trace if (t["ncomp"] or 0) > k)))
query("exp_bound")(lambda s, d: _compare(s, d, {"prune": False}, lambda f, k: _mean(t["exact_pairs"] for t in f.trace)))


def _partitions(res, truth, sec) -> list[np.ndarray]:
    return [c.astype(np.int32) for c in res.partitions]


def _equal(a: list[np.ndarray], b: list[np.ndarray]) -> tuple[int, int]:
    return len(a), sum(measures.same_partition_arrays(x, y) for x, y in zip(a, b))


def _equal_passes(spark, sf, name: str) -> tuple[int, int]:
    """Passes of a workload's fit by blocks, and how many of them give the partition of the dense fit's; where the planner puts the points."""
    f, k = features.WORKLOADS[name]
    p = f(spark, sf).select("id", "x")
    n, d = p.count(), len(p.first()["x"])
    if planner.choose_place(n, d) == "local":
        a, b = _deal(spark, sf, [(name, m, {"keep_partitions": True}) for m in ("block", "dense")], _partitions)
        return _equal(a, b)
    def same(x: DataFrame, y: DataFrame) -> bool:
        pairs = x.join(y.withColumnRenamed("cluster", "other"), "id").select("cluster", "other").distinct()
        return len(set(pairs.agg(F.count("*"), F.count_distinct("cluster"), F.count_distinct("other")).first())) == 1

    with _packed(spark, p, n, d) as pts:
        a, b = (baselines.METHODS[m](pts.afresh(f"{pts.folder}/{m}"), k, keep_partitions=True).partitions for m in ("block", "dense"))
        return len(a), sum(same(x, y) for x, y in zip(a, b))


@query("exp_equal")
def _(spark, sf):
    local = [n for n in _MORE if planner.choose_place(*_workload(spark, sf, n)[1:]) == "local"]
    found = _deal(spark, sf, [(n, m, {"keep_partitions": True}) for n in local for m in ("block", "dense")], _partitions)
    passes = {n: _equal(a, b) for n, a, b in zip(local, found[::2], found[1::2])}
    return spark.createDataFrame([(n, *(passes[n] if n in passes else _equal_passes(spark, sf, n))) for n in _MORE], "workload string, passes int, equal int")


query("exp_arcs")(lambda s, d: _grid(s, d, ("arcs",), ("kmeans", "block"), lambda r_, t, sec: (measures.purity_arrays(t, r_.labels),), "workload string, method string, purity double"))


@query("exp_scale")
def _(spark, sf):
    res = []
    pts = LocalPoints.collect(features.arcs(spark, sf))
    for share in (4, 2, 1):
        n = pts.n // share
        t = time.perf_counter()
        f = engine.fit((pts.ids[:n], pts.x[:n]), 2)
        res.append((n, int(f.params["m"]), float(_mean(x["exact_pairs"] for x in f.trace)) / n, time.perf_counter() - t))
    return spark.createDataFrame(res, "n int, m int, exact_per_point double, seconds double")


_OBJ = _W + ", ob AS (SELECT sum(w * d) AS fit, sum(w * w) AS w2 FROM lk), al AS (SELECT avg(2.5 * dn - s / 2) AS alpha FROM nx) "


@query("objective_terms", _OBJ + "SELECT round(fit, 5) AS fit, round(alpha * w2, 5) AS ridge, round(fit + alpha * w2, 5) AS total FROM ob, al")
def _(spark, sf):
    """Fit and ridge terms of the objective after the first links pass (beta 0), from the links table."""
    links, _ = _links(spark, sf)
    terms = measures.objective(links, 5)
    return terms.select(r("fit", 5).alias("fit"), r("ridge", 5).alias("ridge"), r(F.col("fit") + F.col("ridge"), 5).alias("total"))


@query("objective_after_fit")
def _(spark, sf):
    """Fit, ridge and spectral terms of the objective after a fit."""
    pts = LocalPoints.collect(features.arcs(spark, sf))
    res = engine.fit(pts, 2)
    return spark.createDataFrame([measures.objective_arrays(pts.x, res, pts.last, 2)], "fit double, ridge double, spectral double, total double")


# -- steps and parts of baselines, further -------------------------------------------------------
@query(
    "one_outer_step",
    _W + """, sc AS (SELECT component, sum(mass) AS size FROM cm JOIN ms ON cm.proto_id = ms.proto_id GROUP BY 1),
al AS (SELECT avg(2.5 * dn - s / 2) AS alpha FROM nx),
ow AS (SELECT id, component AS own, size AS own_size FROM lk JOIN cm USING (proto_id) JOIN sc USING (component) WHERE k = 1),
d2 AS (SELECT ds.id, ds.proto_id, ds.x, ds.y, ds.d + alpha * CASE WHEN cm.component = own THEN 0 ELSE 0.5 * (1 / own_size + coalesce(1 / sc.size, 0)) END AS d
  FROM ds JOIN ow ON ds.id = ow.id LEFT JOIN cm ON ds.proto_id = cm.proto_id LEFT JOIN sc ON cm.component = sc.component, al),
r2 AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY d, proto_id) AS k FROM d2),
n2 AS (SELECT id, max(CASE WHEN k = 6 THEN d END) AS dn, sum(CASE WHEN k <= 5 THEN d END) AS s FROM r2 WHERE k <= 6 GROUP BY 1),
l2 AS (SELECT proto_id, x, y, CASE WHEN 5 * dn - s <= 1e-12 * dn THEN 0.2 ELSE (dn - d) / (5 * dn - s) END AS w FROM r2 JOIN n2 ON r2.id = n2.id WHERE k <= 5)
SELECT proto_id, round(sum(w * x) / sum(w), 6) AS a, round(sum(w * y) / sum(w), 6) AS b FROM l2 GROUP BY 1 HAVING sum(w) > 1e-12""",
)
def _(spark, sf):
    """Plain links, components, links with the penalty across components, and the prototypes' new places."""
    pts, state, graph, comp = _graph(spark, sf)
    state.mass, state.comp, state.size, state.beta = graph.mass, comp, protograph.sizes(graph.mass, comp), graph.alpha
    again, _ = pts.links(state, 5, False, "bound", 0)
    a = pts.recenter(state.a)
    return spark.createDataFrame([(i, round(float(v[0]), 6), round(float(v[1]), 6)) for i, v in enumerate(a) if again.mass[i] > 1e-12], "proto_id int, a double, b double")


_NEAR = _W + ", pd AS (SELECT p.id AS i, q.id AS j, (p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y) AS d FROM pts p JOIN pts q ON p.id <> q.id), kn AS (SELECT i, j, row_number() OVER (PARTITION BY i ORDER BY d, j) AS k FROM pd QUALIFY k <= 5) "


@query("knn_graph_points", _NEAR + "SELECT i, j FROM kn")
def _(spark, sf):
    ids, leaves = _arc_leaves(spark, sf)
    return near.spread(spark, leaves, near.neighbour_rows, "i long, j long", 5, ids)


@query(
    "knnmerge_affinity",
    _NEAR + """, wh AS (SELECT id, proto_id AS p FROM rk WHERE k = 1), sg AS (SELECT p, count(*) AS n FROM wh GROUP BY 1),
cr AS (SELECT a.p AS p, b.p AS q, count(*) AS c FROM kn JOIN wh a ON i = a.id JOIN wh b ON j = b.id GROUP BY 1, 2),
bo AS (SELECT least(p, q) AS i, greatest(p, q) AS j, sum(c) AS c FROM cr WHERE p <> q GROUP BY 1, 2)
SELECT i, j, round(c / least(a.n, b.n), 6) AS v FROM bo JOIN sg a ON i = a.p JOIN sg b ON j = b.p""",
)
def _(spark, sf):
    """Edges of the points' neighbour graph between the groups of the closest prototypes."""
    ids, leaves = _arc_leaves(spark, sf)
    t = map_best(features.arcs(spark, sf), _protos(spark, sf)).select("id", "who").toArrow()
    who = np.asarray(t.column("who"))[np.argsort(np.asarray(t.column("id")))]
    size = np.bincount(who)
    sizes = F.broadcast(spark.createDataFrame([(i, int(n)) for i, n in enumerate(size)], "p int, n long"))  # a row for each prototype
    c = near.spread(spark, leaves, near.cross_rows, "i int, j int, c long", 5, who).groupBy("i", "j").agg(F.sum("c").alias("c"))
    both = c.join(sizes.toDF("i", "ni"), "i").join(sizes.toDF("j", "nj"), "j")
    return both.select("i", "j", r(F.col("c") / F.least("ni", "nj")).alias("v"))


@query(
    "globalmerge_first_steps",
    _W + """, s0 AS (SELECT avg(x) AS a, avg(y) AS b FROM pts), b0 AS (SELECT id, x, y, (x - a) * (x - a) + (y - b) * (y - b) AS best FROM pts, s0),
s1 AS (SELECT q.id, q.x, q.y FROM b0 p, pts q GROUP BY 1, 2, 3 ORDER BY round(sum(greatest(p.best - (p.x - q.x) * (p.x - q.x) - (p.y - q.y) * (p.y - q.y), 0)), 9) DESC, q.id LIMIT 1),
b1 AS (SELECT b0.id, b0.x, b0.y, least(best, (b0.x - s1.x) * (b0.x - s1.x) + (b0.y - s1.y) * (b0.y - s1.y)) AS best FROM b0, s1),
s2 AS (SELECT q.id, q.x, q.y FROM b1 p, pts q GROUP BY 1, 2, 3 ORDER BY round(sum(greatest(p.best - (p.x - q.x) * (p.x - q.x) - (p.y - q.y) * (p.y - q.y), 0)), 9) DESC, q.id LIMIT 1)
SELECT 1 AS step, id FROM s1 UNION ALL SELECT 2, id FROM s2""",
)
def _(spark, sf):
    pts = LocalPoints.collect(features.arcs(spark, sf))
    _, chosen = baselines.global_seeds(pts.x, 3)
    return spark.createDataFrame([(s + 1, int(pts.ids[j])) for s, j in enumerate(chosen)], "step int, id long")


_DB = _NN + """, nb AS (SELECT p.id AS i, q.id AS j FROM pts p, pts q, rd WHERE (p.x - q.x) * (p.x - q.x) + (p.y - q.y) * (p.y - q.y) <= eps * eps * (1 + 1e-12)),
co AS (SELECT i FROM nb GROUP BY 1 HAVING count(*) >= 4), ce AS (SELECT i, j FROM nb WHERE i IN (FROM co) AND j IN (FROM co)),
cl AS (SELECT i, min(j) AS label FROM (WITH RECURSIVE t(i, j) AS (SELECT i, j FROM ce UNION SELECT t.i, ce.j FROM t JOIN ce ON t.j = ce.i) SELECT * FROM t) GROUP BY 1) """


def _cores(spark, leaves: near.Leaves) -> tuple:
    """Neighbours, distances, the bound of a squared distance and whether a point is a core point: its third other one is within it."""
    nb, d = _reach(spark, leaves, 3)
    eps = _radius(d)
    most = eps * eps * (1 + 1e-12)
    return nb, d, most, d[:, 2] <= most if d.shape[1] == 3 else np.zeros(len(d), bool)


def _density(spark, sf):
    """ids, core and the position of the first core point of each point's cluster (the number of points for noise)."""
    ids, leaves = _arc_leaves(spark, sf)
    nb, d, most, core = _cores(spark, leaves)
    t = near.spread(spark, leaves, near.forest_rows, "i long, j long", most, core).toArrow()
    root = near.roots(leaves.n, np.asarray(t.column("i")), np.asarray(t.column("j")))
    label = np.where(core, root, leaves.n)
    reach = np.where((d <= most) & core[nb], label[nb], leaves.n)  # fewer than four with itself: all are among the three
    return ids, core, np.where(core, label, reach.min(1, initial=leaves.n))


@query("dbscan_core", _DB + "SELECT id, id IN (FROM co) AS core FROM pts")
def _(spark, sf):
    import pyarrow as pa

    ids, leaves = _arc_leaves(spark, sf)
    return spark.createDataFrame(pa.table({"id": ids, "core": _cores(spark, leaves)[3]}), "id long, core boolean")


@query("dbscan_labels", _DB + "SELECT id, coalesce(cl.label, (SELECT min(c.label) FROM nb JOIN cl c ON nb.j = c.i WHERE nb.i = pts.id), -1) AS first_core FROM pts LEFT JOIN cl ON pts.id = cl.i")
def _(spark, sf):
    """The smallest core point of each point's cluster; a border point joins the smallest of its clusters, noise is -1."""
    import pyarrow as pa

    ids, _, label = _density(spark, sf)
    first = np.append(ids, -1)[label]
    return spark.createDataFrame(pa.table({"id": ids, "first_core": first}), "id long, first_core long")


_LN = "l AS (SELECT *, row_number() OVER (ORDER BY l_orderkey, l_linenumber, l_partkey, l_suppkey, l_shipdate, l_extendedprice) - 1 AS id FROM lineitem)"
_MIX = f"WITH {_LN}, j AS (SELECT l.*, CAST(p_size AS DOUBLE) AS ps, o_totalprice, p_type, month(l_shipdate) AS mo FROM l JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey), lv AS (SELECT list_sort(list(DISTINCT p_type)) AS t FROM part)"
_Z = "({c} - (SELECT avg({c}) FROM j)) / (SELECT stddev_pop({c}) FROM j)"
_MIXED = [_Z.format(c=c) for c in ("l_quantity", "l_extendedprice", "l_discount", "l_tax", "ps", "o_totalprice")] + ["ln(1 + l_extendedprice)"] + [f"mo = {i}" for i in range(1, 13)]


@query("feat_lineitem_mixed", _MIX + " SELECT id, k, v FROM (" + " UNION ALL ".join(f"SELECT id, {i} AS k, round(CAST({e} AS DOUBLE), 6) AS v FROM j" for i, e in enumerate(_MIXED)) + ") UNION ALL SELECT id, -1, CAST(list_position(t, p_type) - 1 AS DOUBLE) FROM j, lv")
def _(spark, sf):
    """Numbers and months of W7, and which of the type columns is hot (as dimension -1)."""
    first = 7 + 12 + 4 + 7  # numbers, months, quarters, line numbers
    types = len(features.levels(table(spark, sf, "part", ["p_type"]), "p_type"))
    x = features.lineitem_mixed(spark, sf).withColumn("hot", F.array_position(F.slice("x", first + 1, types), F.lit(1.0)).cast("double") - 1)
    return x.select("id", F.posexplode(F.slice("x", 1, 19)).alias("k", "v")).withColumn("v", r("v")).unionByName(x.select("id", F.lit(-1).alias("k"), F.col("hot").alias("v")))


_COD = f"WITH {_LN}, j AS (SELECT l.*, p_brand, p_size, s_nationkey, c_nationkey FROM l JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey), q AS (SELECT quantile_cont(l_extendedprice, [0.1, 0.2, 0.3, 0.4, 0.5, 0.6, 0.7, 0.8, 0.9]) AS e FROM j)"
_CODES = ["l_quantity", "round(l_discount * 100)", "round(l_tax * 100)", "len(list_filter(e, lambda v: l_extendedprice > v))", "month(l_shipdate)", "(dayofweek(l_shipdate) + 6) % 7", "p_size", "CAST(regexp_extract(p_brand, '([0-9]+)', 1) AS INTEGER)", "s_nationkey", "c_nationkey"]


@query("feat_lineitem_codes", _COD + " " + " UNION ALL ".join(f"SELECT id, {i} AS k, CAST({e} AS DOUBLE) AS v FROM j, q" for i, e in enumerate(_CODES)))
def _(spark, sf):
    return features.lineitem_codes(spark, sf).select("id", F.posexplode("x").alias("k", "v"))


@query("seed_rounds", "SELECT true AS enough, true AS inside, true AS fewer")
def _(spark, sf):
    """Seeding by rounds: as many points of the set as wanted, and adaptively no more."""
    p = features.arcs(spark, sf)
    a, b = seeding.rounds(p, 40, 42), seeding.rounds(p, 40, 42, adaptive=True, least=6)
    known = {tuple(v) for v in matrix(p.select("x").toArrow().column("x")).tolist()}
    return spark.createDataFrame([(len(a) == 40, all(tuple(v) in known for v in a.tolist()), 6 <= len(b) <= 160)], "enough boolean, inside boolean, fewer boolean")


@query("sweep_m")
def _(spark, sf):
    """NMI by number of prototypes."""
    p = features.arcs(spark, sf).select(F.col("id").cast("long").alias("id"), "x", "label").toArrow()
    ids, lab = np.asarray(p.column("id")), np.array(p.column("label").to_pylist())
    found = engine.sweep_m((ids, matrix(p.column("x"))), 2, [10, 20, 40, 80], lab[np.argsort(ids, kind="stable")])
    return spark.createDataFrame([(int(m), float(v)) for m, v in found], "m int, nmi double")


@query("silhouette_value")
def _(spark, sf):
    pts = LocalPoints.collect(features.arcs(spark, sf))
    return spark.createDataFrame([(measures.silhouette(pts.x, engine.fit(pts, 2).labels),)], "silhouette double")


@query("state_bytes", "SELECT CAST(8 * ((n + m) * 4 + n * 12 + m + 3 * e + 2) AS BIGINT) AS bytes FROM (SELECT count(*) AS n, CAST(floor(sqrt(count(*) * 2)) AS BIGINT) AS m FROM part), (SELECT count(*) AS e FROM (" + _W + "SELECT * FROM af))")
def _(spark, sf):
    """What a pass over the arcs holds, by the affinity's real number of entries (no tails, rank 1)."""
    pts, state, graph, _ = _graph(spark, sf)
    return spark.createDataFrame([(measures.state_bytes(pts.n, 2, len(state.a), 5, 1, len(graph.g), 0),)], "bytes long")


# -- streams -------------------------------------------------------------------------------------
def _stream(spark, sf: str, make, mode: str) -> DataFrame:
    from .relational import _folder
    from .streaming import stream

    return stream.drain(make(stream, stream.read_events(spark, f"{sf}/events.parquet")), _folder(spark), mode)



def _windows(df: DataFrame, *cols: str) -> DataFrame:
    return df.select(F.date_format("window.start", "yyyy-MM-dd HH:mm:ss").alias("start"), *cols, "n")


query("stream_tumbling", "SELECT strftime(time_bucket(INTERVAL 6 HOUR, ts), '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM events GROUP BY 1, 2")(lambda s, d: _windows(_stream(s, d, lambda m, e: m.tumbling(e), "complete"), "event_type"))
query("stream_sliding", "SELECT strftime(b, '%Y-%m-%d %H:%M:%S') AS start, event_type, count(*) AS n FROM (SELECT event_type, unnest([date_trunc('hour', ts), date_trunc('hour', ts) - INTERVAL 1 HOUR]) AS b FROM events) GROUP BY 1, 2")(lambda s, d: _windows(_stream(s, d, lambda m, e: m.sliding(e), "complete"), "event_type"))
query("stream_session", "WITH a AS (SELECT user_id, ts, event_id, CASE WHEN ts - lag(ts) OVER w < INTERVAL 1 HOUR THEN 0 ELSE 1 END AS f FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)), b AS (SELECT *, sum(f) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS UNBOUNDED PRECEDING) AS g FROM a) SELECT strftime(min(ts), '%Y-%m-%d %H:%M:%S') AS start, user_id, count(*) AS n FROM b GROUP BY user_id, g")(lambda s, d: _windows(_stream(s, d, lambda m, e: m.sessions(e), "complete"), "user_id"))
query("stream_dedup", "SELECT event_id FROM events")(lambda s, d: _stream(s, d, lambda m, e: m.dedup(e.unionByName(e)).select("event_id"), "append"))
query("stream_join", "SELECT a.event_id AS purchase, b.event_id AS error FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'purchase' AND b.event_type = 'error' AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 10 MINUTE")(lambda s, d: _stream(s, d, lambda m, e: m.errors_after_purchase(e), "append"))


@query("stream_score")
def _(spark, sf):
    """Events scored by a model of (value, k) fitted on the batch."""
    def points(e):
        return e.select(F.col("event_id").alias("id"), F.array(F.log1p("value"), F.get_json_object("props", "$.k").cast("double") / 100).alias("x"))

    pts = LocalPoints.collect(points(table(spark, sf, "events")))
    model = engine.fit(pts, 3, m=40)
    return _stream(spark, sf, lambda m, e: m.score(points(e), model), "append")


@query("stream_late", "WITH c AS (SELECT *, row_number() OVER (ORDER BY ts, event_id) AS p, count(*) OVER () AS n FROM events), w AS (SELECT max(ts) AS top FROM c WHERE p > n // 2) SELECT CAST(count(*) AS BIGINT) AS kept FROM c, w WHERE p > n // 2 OR epoch_ms(ts) > epoch_ms(top) - 3600000")
def _(spark, sf):
    """Events kept when the older half arrives after the newer one and lateness is bounded by an hour."""
    from .relational import _folder
    from .streaming import stream

    return stream.late(spark, table(spark, sf, "events"), _folder(spark))


@query("stream_state", "SELECT user_id, count(*) AS n, round(avg(value), 4) AS mean FROM events GROUP BY 1")
def _(spark, sf):
    """Running count and mean of each user, kept as state across micro-batches."""
    from .relational import _folder
    from .streaming import stream

    seen = stream.running(stream.read_events(spark, f"{sf}/events.parquet"))
    last = stream.drain(seen, _folder(spark), "update").groupBy("user_id").agg(F.max_by(F.struct("n", "mean"), "n").alias("s"))
    return last.select("user_id", "s.n", r("s.mean", 4).alias("mean"))
