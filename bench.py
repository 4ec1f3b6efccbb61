"""Headline timings at $BENCH_SF_DIR on local[$BENCH_CPUS]; prints one JSON line."""

import json
import os
import time

from pyspark.sql import SparkSession
from pyspark.sql import functions as F

from partfuse import catalogue, method_queries, ship
from partfuse import sources as S
from partfuse.model import labels_from_columns
from partfuse.operators import baselines as B
from partfuse.operators import measures as M
from partfuse.operators import methods as P

SF = os.environ.get("BENCH_SF_DIR", "/root/testdata/sf0.1")
CPUS = os.environ.get("BENCH_CPUS", "4")
POINTS = (50_000, 100_000, 500_000, 1_000_000)


def planted(spark, per, sample):
    """The scaling experiment: nine k-means runs on planted blobs, fused through a sample; k of the main clusters."""
    pts = S.planted_blobs(spark, 5, per).cache()
    runs = B.kmeans_sweep(pts, range(2, 11), ["x", "y"])
    labels = labels_from_columns(runs, "id", [f"km{k}" for k in range(2, 11)])
    return P.report(P.sample_and_assign(labels, "average_merge", sample))


def scaling(spark):
    """Seconds of the fusion alone by number of points; the nine inputs are made before (and timed apart)."""
    out = {}
    for points in POINTS:
        t = time.time()
        pts = S.planted_blobs(spark, 5, points // 6)
        runs = B.kmeans_sweep(pts, range(2, 11), ["x", "y"]).select("id", *(f"km{k}" for k in range(2, 11))).cache()
        runs.count()
        made = time.time()
        r = P.report(P.sample_and_assign(labels_from_columns(runs, "id", [f"km{k}" for k in range(2, 11)]), "average_merge", 1000)).first()
        out[str(points)] = {"inputs": round(made - t, 2), "fusion": round(time.time() - made, 2), "k": r["k"]}
        spark.catalog.clearCache()
    return out


def sample_sizes(spark):
    """Time share and impurity by sample size, against the run over all rows (0)."""
    labels, classes = S.events_class(spark, SF)
    got = method_queries.sample_curve(labels, classes, (400, 1600)).collect()
    return {str(r["sample_size"]): {"seconds": round(r["seconds"], 2), "time_share": round(r["time_share"], 2), "impurity": round(r["impurity"], 2), "k": r["k"]} for r in got}


def runs(spark):
    census = lambda: S.star_census(spark, SF)
    yield "best_input_orders", lambda: catalogue.Q["best_input_orders"](spark, SF)
    yield "disagreement_matrix_events", lambda: catalogue.Q["disagreement_matrix_events"](spark, SF)
    yield "majority_bound_orders", lambda: catalogue.Q["majority_bound_orders"](spark, SF)
    yield "average_merge_orders", lambda: P.report(P.average_merge(S.orders_mixed(spark, SF)))
    yield "ball_carving_040_lineitem", lambda: P.report(P.ball_carving(S.lineitem_flags(spark, SF), 0.4))
    yield "center_splitting_events", lambda: P.report(P.center_splitting(S.events_cat(spark, SF)))
    yield "local_moves_customer", lambda: P.report(P.local_moves(S.customer_hier(spark, SF)))
    yield "census_sample_and_assign", lambda: P.report(P.sample_and_assign(census(), "center_splitting", 4000))
    yield "pair_distance_customer_sparse", lambda: M.pair_distances(S.customer_hier(spark, SF), "atom", below=0.5).agg(F.count("*"))
    yield "planted_60k_sample_1000", lambda: planted(spark, 10_000, 1000)


def main():
    spark = SparkSession.builder.master(f"local[{CPUS}]").config("spark.sql.shuffle.partitions", CPUS).config("spark.ui.enabled", "false").config("spark.ui.showConsoleProgress", "false").config("spark.driver.memory", "5g").config("spark.sql.session.timeZone", "UTC").getOrCreate()
    spark.sparkContext.setLogLevel("ERROR")
    ship(spark)
    catalogue.Q["input_costs_customer"](spark, SF).collect()  # a real query, so that start-up is in no figure
    out = {}
    for name, f in runs(spark):
        t = time.time()
        f().collect()
        out[name] = round(time.time() - t, 2)
        spark.catalog.clearCache()
    more = {}
    for name, f in (("scaling", scaling), ("sample_sizes", sample_sizes)):
        more[name] = f(spark)
        spark.catalog.clearCache()
    print(json.dumps({"metric": "total_seconds", "value": round(sum(out.values()), 2), "unit": "sec", "queries": out, "sf": SF.rstrip("/").rsplit("sf", 1)[-1], **more}))


if __name__ == "__main__":
    main()
