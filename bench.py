"""Headline queries; prints one JSON line.  BENCH_SF_DIR and BENCH_CPUS choose the input and the cores."""

from __future__ import annotations

import json
import os
import time

os.environ.setdefault("PYTHONWARNINGS", "ignore")

from pyspark.sql import SparkSession  # noqa: E402


def main() -> None:
    sf = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
    cpus = os.environ.get("BENCH_CPUS", "8")
    spark = SparkSession.builder.master(f"local[{cpus}]").config("spark.sql.shuffle.partitions", cpus).config("spark.driver.memory", "8g").config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").getOrCreate()
    spark.sparkContext.setLogLevel("OFF")
    from multiproto import methods, relational
    from multiproto.functions import features
    from multiproto.operators import baselines, seeding
    from multiproto.operators.kernel import State
    from multiproto.operators.points import LocalPoints, map_links, matrix, reduce_links
    from multiproto.operators.projection import basis

    points: dict = {}

    def load(name: str) -> None:
        points[name] = LocalPoints.collect(features.WORKLOADS[name][0](spark, sf))

    def fit(name: str, method: str, **options):
        p = points[name]
        return baselines.METHODS[method](LocalPoints(p.ids, p.x), features.WORKLOADS[name][1], **options)

    def spark_pass(name: str):
        """One links pass and its reduction with the points left in Spark."""
        df, k = features.WORKLOADS[name][0](spark, sf), features.WORKLOADS[name][1]
        m = int((df.count() * k) ** 0.5)
        a = matrix(seeding.uniform(df, m, 42).select("x").toArrow().column("x"))
        state = State(a, basis(a))
        state.project()
        return reduce_links(map_links(df, state, 5), m, 5)

    rows = lambda f: (lambda: f(spark, sf).write.format("noop").mode("overwrite").save())
    work = {
        **{f"load_{n}": (lambda n=n: load(n)) for n in ("arcs", "embeddings", "part", "events")},
        "fit_arcs_block": lambda: fit("arcs", "block"),
        "fit_arcs_seeded": lambda: fit("arcs", "seeded"),
        "fit_arcs_adaptive": lambda: fit("arcs", "adaptive"),
        "fit_embeddings_block": lambda: fit("embeddings", "block"),
        "fit_embeddings_sketched": lambda: fit("embeddings", "sketched"),
        "fit_embeddings_dense": lambda: fit("embeddings", "dense"),
        "fit_arcs_dense": lambda: fit("arcs", "dense"),
        "fit_part_block": lambda: fit("part", "block"),
        "fit_events_block": lambda: fit("events", "block"),
        "links_pass_events_spark": lambda: spark_pass("events"),
        "links_pass_orders_spark": lambda: spark_pass("orders"),
        "feat_lineitem_codes": rows(features.lineitem_codes),
        "affinity_pairs": rows(methods.Q["affinity_pairs"]),
        "nmi_value": rows(methods.Q["nmi_value"]),
        "op_agg_cube": rows(relational.Q["op_agg_cube"]),
        "op_join_interval": rows(relational.Q["op_join_interval"]),
        "op_win_range": rows(relational.Q["op_win_range"]),
    }
    seconds, failed, flags = {}, {}, {}
    for name, run in work.items():
        t = time.perf_counter()
        try:
            done = run()
            if name.startswith("fit_") and done.flag:
                flags[name] = done.flag
            seconds[name] = round(time.perf_counter() - t, 3)
        except Exception as e:  # noqa: BLE001  a failing query must not hide the others
            failed[name] = str(e)[:200]
    ratios = {}
    for other in ("dense", "sketched"):
        for name in ("embeddings", "arcs"):
            ours, theirs = seconds.get(f"fit_{name}_block"), seconds.get(f"fit_{name}_{other}")
            if ours and theirs:
                ratios[f"{other}_over_block_{name}"] = round(theirs / ours, 2)
    print(json.dumps({"metric": "headline_total", "value": round(sum(seconds.values()), 3), "unit": "sec", "queries": seconds, "sf": sf.rsplit("sf", 1)[-1], "ratios": ratios, "unfinished": flags, **({"failed": failed} if failed else {})}))


if __name__ == "__main__":
    main()
