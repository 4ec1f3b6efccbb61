"""Queries of the methods on the given tables, with SQL that solves each method by recursion, and the experiment workloads."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import recursive_sql as R
from . import sources as S
from .model import FusionResult, LabelTable, labels_from_columns
from .operators import baselines as B
from .operators import measures as M
from .operators import methods as P
from .operators.atoms import collapse, numbered
from .operators.rounds import shared_table

_LONG = "bigint"


def plain_atoms(r: FusionResult) -> DataFrame:
    """labels, cnt, the least atom of the cluster (in the order of the tuples, from 1), and whether the copies stay apart."""
    s = r.labels.sources
    cond = reduce(lambda c, x: c & F.col(f"l.{x}").eqNullSafe(F.col(f"r.{x}")), s, F.lit(True))
    at = numbered(r.labels).select(*s, F.col("atom_id").alias("i")).alias("l")
    both = at.join(r.atoms.alias("r"), cond).select(*(F.col(f"l.{x}").alias(x) for x in s), F.col("r.cnt").alias("cnt"), "i", F.col("r.cluster").alias("c"), F.col("r.split").cast("int").alias("split"))
    least = both.groupBy("c").agg((F.min("i") + 1).alias("cluster"))
    return both.join(least, "c").select(*s, "cnt", "cluster", "split")


class Proof:
    """SQL over the atoms of one table of the catalogue."""

    def __init__(self, atoms_sql: str, cols: tuple[str, ...], num: str, den: int):
        self.cols, self.den = cols, den
        self.base = f"WITH RECURSIVE {atoms_sql}, {R.pairs_of_atoms(num)}"
        self.own = " + ".join(f"CASE WHEN a.{c} IS NULL THEN 1 ELSE 0 END" for c in cols)
        self.parts = {
            "average_merge": R.average_merge(den, "{o}"),
            "average_merge_k10": R.average_merge(den, "{o}", 10, "true"),
            "ball_carving_025": R.ball_carving(den, (1, 4), "{o}", own=self.own),
            "ball_carving_040": R.ball_carving(den, (2, 5), "{o}", own=self.own),
            "center_splitting": R.center_splitting(den, "{o}"),
            "local_moves": "{o}_a AS (SELECT i, i AS c FROM a), " + R.local_moves(den, "{o}_a", "{o}"),
            "local_moves_from_one": "{o}_a AS (SELECT i, 1 AS c FROM a), " + R.local_moves(den, "{o}_a", "{o}"),
            "all_singletons": "{o} AS (SELECT i, i AS c, true AS split FROM a)",
            "single_cluster": "{o} AS (SELECT i, 1 AS c, false AS split FROM a)",
        }
        pay = " UNION ALL ".join(f"SELECT '{c}' AS src, (SELECT sum(d.w::HUGEINT * CASE WHEN l.{c} = r.{c} THEN d.num ELSE {den} - d.num END) FROM d JOIN a l ON l.i = d.x JOIN a r ON r.i = d.y WHERE d.x < d.y) + (SELECT coalesce(sum(a.cnt * (a.cnt - 1) // 2 * CASE WHEN a.{c} IS NULL THEN {den} - ({self.own}) ELSE ({self.own}) END), 0) FROM a) AS pay" for c in cols)
        label = "CASE src " + " ".join(f"WHEN '{c}' THEN a.{c}::VARCHAR" for c in cols) + " END"
        self.parts["best_input"] = f"{{o}}_i AS ({pay}), {{o}} AS (SELECT i, min(i) OVER (PARTITION BY coalesce(v, 'x' || i), v IS NULL) AS c, v IS NULL AS split FROM (SELECT i, {label} AS v FROM a, (SELECT src FROM {{o}}_i ORDER BY pay, src LIMIT 1)))"

    def frag(self, method: str, out: str) -> str:
        return self.parts[method].replace("{o}", out)

    def refined(self, method: str, out: str) -> str:
        """The method, improved by local moves; copies that a method keeps apart start as one cluster of their own."""
        first, start = f"{out}f", f"{out}g"
        return f"{self.frag(method, first)}, {start} AS (SELECT i, CASE WHEN split THEN -i ELSE c END AS c FROM {first}), {R.local_moves(self.den, start, out)}"

    def atoms(self, frag: str) -> str:
        c = ", ".join(f"a.{x}" for x in self.cols)
        return f"{self.base}, {frag} SELECT {c}, a.cnt, z.c AS cluster, z.split::INT AS split FROM z JOIN a USING (i)"

    def objects(self, frag: str) -> str:
        """id and the least id of its cluster, from t (id, labels)."""
        on = " AND ".join(f"t.{x} IS NOT DISTINCT FROM a.{x}" for x in self.cols)
        return f"{self.base}, {frag} SELECT t.id, CASE WHEN z.split THEN t.id ELSE min(t.id) OVER (PARTITION BY z.c, z.split) END AS cluster FROM t JOIN a ON {on} JOIN z USING (i)"

    def bound(self) -> str:
        return f"((SELECT coalesce(sum(w::HUGEINT * least(num, {self.den} - num)), 0) FROM d WHERE x < y) + (SELECT coalesce(sum(a.cnt * (a.cnt - 1) // 2 * least({self.own}, {self.den} - ({self.own}))), 0) FROM a))::BIGINT"

    def table(self, methods: list[tuple[str, str]], classes: str | None = None) -> str:
        """method, k, n, d2, bound_d2 and the minority of each; classes: a relation (id, class) beside t."""
        frags, rows = [], []
        on = " AND ".join(f"t.{x} IS NOT DISTINCT FROM a.{x}" for x in self.cols)
        for i, (name, frag) in enumerate(methods):
            frags.append(frag.replace("{o}", f"z{i}"))
            minority = "NULL::BIGINT"
            if classes:
                minority = f"""(SELECT sum(s - m) FROM (SELECT sum(n) AS s, max(n) AS m FROM (SELECT CASE WHEN z.split THEN -t.id ELSE z.c END AS g, k.class, count(*) AS n
                  FROM t JOIN a ON {on} JOIN z{i} z USING (i) JOIN {classes} k USING (id) WHERE k.class IS NOT NULL GROUP BY ALL) GROUP BY g))::BIGINT"""
            rows.append(f"SELECT '{name}' AS method, k, n, d2, {self.bound()} AS bound_d2, {minority} AS minority FROM ({R.cost(self.den, f'z{i}', self.own)})")
        return f"{self.base}, {', '.join(frags)} " + " UNION ALL ".join(rows)


#: The rows of the comparison tables: our name, the method, and whether local moves follow.
TABLE_METHODS = ["best_input", "average_merge", "center_splitting", "ball_carving_040", "local_moves", "all_singletons"]


def method_table(labels: LabelTable, classes: DataFrame | None = None) -> DataFrame:
    """A row for each method: k, n, d2, the majority bound and the minority (objects outside their cluster's majority class)."""
    merged = P.average_merge(labels)
    results = {"best_input": P.best_input(labels), "average_merge": merged, "center_splitting": P.center_splitting(labels), "ball_carving_040": P.ball_carving(labels, 0.4), "local_moves": P.refine(merged), "all_singletons": P.all_singletons(labels)}
    bound = M.majority_bound(labels)
    out = None
    for name, r in results.items():
        row = P.report(r).select(F.lit(name).alias("method"), "k", "n", F.col("d2").cast(_LONG).alias("d2"))
        if classes is not None:
            row = row.crossJoin(M.impurity(r.assignment().join(classes, "id"), "cluster", "class").select(F.col("minority").cast(_LONG).alias("minority")))
        else:
            row = row.withColumn("minority", F.lit(None).cast(_LONG))
        out = row if out is None else out.unionByName(row)
    return out.crossJoin(bound.select(F.col("bound_d2").cast(_LONG).alias("bound_d2"))).select("method", "k", "n", "d2", "bound_d2", "minority")


def class_row(labels: LabelTable, classes: DataFrame) -> DataFrame:
    """The class labels as a clustering: objects without a class are left out of both its cost and its pairs."""
    known = labels.df.join(classes.filter("class is not null"), labels.id_col)
    part = LabelTable(known.select(labels.id_col, *labels.sources), labels.id_col, labels.sources, labels.weights, labels.scale, labels.missing)
    cost = M.twice_cost(part, known.withColumn("cluster", F.col("class")))
    return cost.crossJoin(M.majority_bound(part)).select(F.lit("class").alias("method"), "k", "n", F.col("d2").cast(_LONG).alias("d2"), F.col("bound_d2").cast(_LONG).alias("bound_d2"), F.lit(0).cast(_LONG).alias("minority"))


def rival_table(labels: LabelTable, classes: DataFrame, theta: float, phi: float, ks: tuple[int, ...]) -> DataFrame:
    """Both rivals at several numbers of clusters; they take missing labels as values, their cost is that of the fusion's policy."""
    as_value = LabelTable(labels.df, labels.id_col, labels.sources, labels.weights, labels.scale, "as_value")
    out = None
    for k in ks:
        for name, atoms in ((f"link_count_{k}", B.link_count_clusters(as_value, k, theta)), (f"info_loss_{k}", B.info_loss_clusters(as_value, k, phi))):
            r = FusionResult(name, labels, atoms.persist())
            row = P.report(r).select(F.lit(name).alias("method"), "k", "n", F.col("d2").cast(_LONG).alias("d2"))
            row = row.crossJoin(M.impurity(r.assignment().join(classes, "id"), "cluster", "class").select(F.col("minority").cast(_LONG).alias("minority")))
            out = row if out is None else out.unionByName(row)
    return out


def fused_blobs(spark: SparkSession, k_star: int, per: int = 100, seed: int = 1, sample: int | None = None) -> DataFrame:
    """k of the fusion of nine k-means runs on planted blobs, and its agreement with the planted groups away from noise."""
    pts = S.planted_blobs(spark, k_star, per, seed=seed).cache()
    runs = B.kmeans_sweep(pts, range(2, 11), ["x", "y"])
    labels = labels_from_columns(runs, "id", [f"km{k}" for k in range(2, 11)])
    r = P.sample_and_assign(labels, "average_merge", sample) if sample else P.average_merge(labels)
    got = r.assignment().join(pts.select("id", "planted"), "id").filter("planted >= 0")
    big = got.groupBy("cluster").agg(F.count("*").alias("n")).filter(F.col("n") >= per / 4)
    return big.agg(F.count("*").alias("main_clusters")).crossJoin(M.pair_agreement(got, "cluster", "planted").select(F.round("agreement", 4).alias("agreement")))


def fused_shapes(points: DataFrame, features: list[str], truth: str, k: int = 7) -> DataFrame:
    """Agreement with the planted groups of each vanilla input and of their fusion."""
    labels = B.vanilla_inputs(points, features, k)
    fused = P.average_merge(labels).assignment().select("id", F.col("cluster").alias("fused"))
    both = shared_table(labels.df.join(points.select("id", truth), "id").join(fused, "id"), "fused-shapes")
    rows = [M.pair_agreement(both, c, truth).select(F.lit(c).alias("clustering"), F.round("agreement", 4).alias("agreement")) for c in (*labels.sources, "fused")]
    return reduce(DataFrame.unionByName, rows)


def sample_curve(labels: LabelTable, classes: DataFrame, sizes: tuple[int, ...], base: str = "average_merge") -> DataFrame:
    """Sample size (0: all rows), seconds, share of the time of the unsampled run, k, d2 and impurity."""
    import time

    rows = []
    for size in (0, *sizes):
        began = time.time()
        r = P.sample_and_assign(labels, base, size) if size else P.METHODS[base](labels)
        got = P.report(r).first()
        took = time.time() - began
        pure = M.impurity(r.assignment().join(classes, "id"), "cluster", "class").first()["impurity"]
        rows.append((size, took, took / (rows[0][1] if rows else took), got["k"], int(got["d2"]), pure))
    return labels.df.sparkSession.createDataFrame(rows, "sample_size int, seconds double, time_share double, k long, d2 long, impurity double")


def census(spark: SparkSession, sf_dir: str, sample: int = 4000) -> DataFrame:
    """The census-like workload: k, cost and impurity of a sampled fusion of the joined star."""
    labels, rows = S.star_census_class(spark, sf_dir)
    r = P.sample_and_assign(labels, "center_splitting", sample)
    per = rows.groupBy(*labels.sources, "class").agg(F.count("*").alias("n"))
    cond = reduce(lambda c, x: c & F.col(f"l.{x}").eqNullSafe(F.col(f"r.{x}")), labels.sources, F.lit(True))
    cells = per.alias("l").join(r.atoms.alias("r"), cond).groupBy(F.col("r.cluster").alias("cluster"), "l.class").agg(F.sum("l.n").alias("n"))
    of = cells.groupBy("cluster").agg(F.sum("n").alias("s"), F.max("n").alias("m")).agg(F.sum("s").alias("rows"), (100.0 * F.sum(F.col("s") - F.col("m")) / F.sum("s")).alias("impurity"))
    return P.report(r).crossJoin(of)


def register(add, tables: dict, den_of, num_of, atoms_of) -> None:  # noqa: C901
    """Adds the queries and their SQL to the catalogue."""
    proof = {n: Proof(atoms_of(n), tables[n][1], num_of(tables[n][1]), den_of(n)) for n in ("lineitem", "documents", "orders", "customer", "embedding_bits")}
    runs = {
        "average_merge": P.average_merge, "ball_carving_025": P.ball_carving, "ball_carving_040": lambda t: P.ball_carving(t, 0.4), "center_splitting": P.center_splitting, "local_moves": P.local_moves,
        "best_input": P.best_input,
    }

    for method, run in runs.items():
        add(f"{method}_atoms_lineitem", proof["lineitem"].atoms(proof["lineitem"].frag(method, "z")))(lambda s, d, f=run: plain_atoms(f(S.lineitem_flags(s, d))))
        if method != "best_input":
            add(f"{method}_objects_documents", proof["documents"].objects(proof["documents"].frag(method, "z")))(lambda s, d, f=run: f(S.documents_missing(s, d)).assignment())
    add("refined_average_merge_lineitem", proof["lineitem"].atoms(proof["lineitem"].refined("average_merge", "z")))(lambda s, d: plain_atoms(P.refine(P.average_merge(S.lineitem_flags(s, d)))))
    add("refined_ball_carving_documents", proof["documents"].objects(proof["documents"].refined("ball_carving_025", "z")))(lambda s, d: P.refine(P.ball_carving(S.documents_missing(s, d))).assignment())

    add("average_merge_orders", proof["orders"].objects(proof["orders"].frag("average_merge", "z")))(lambda s, d: P.average_merge(S.orders_mixed(s, d)).assignment())
    add("ball_carving_025_customer", proof["customer"].objects(proof["customer"].frag("ball_carving_025", "z")))(lambda s, d: P.ball_carving(S.customer_hier(s, d)).assignment())
    add("local_moves_embedding_bits", proof["embedding_bits"].objects(proof["embedding_bits"].frag("local_moves", "z")))(lambda s, d: P.local_moves(S.embedding_bits(s, d)).assignment())
    line = proof["lineitem"]
    add("average_merge_k10_lineitem", line.atoms(line.frag("average_merge_k10", "z")))(lambda s, d: plain_atoms(P.average_merge(S.lineitem_flags(s, d), k=10)))
    add("average_merge_k10_orders")(lambda s, d: P.report(P.average_merge(S.orders_mixed(s, d), k=10)))

    # the distributed forms, on data where ties don't decide
    uneven = {"flag": 29, "status": 21, "qty": 17, "disc": 13, "tax": 10}  # every tuple has one nearest, so no tie decides
    weighted = Proof(atoms_of("lineitem"), tables["lineitem"][1], num_of(tables["lineitem"][1], weights=uneven), 2 * sum(uneven.values()))
    add("average_merge_rounds_lineitem", weighted.atoms(weighted.frag("average_merge", "z")))(lambda s, d: plain_atoms(P.average_merge(S.lineitem_flags(s, d, weights=uneven), cap=10)))
    for method in ("average_merge", "ball_carving_040", "center_splitting", "local_moves"):
        add(f"{method}_weighted_lineitem", weighted.atoms(weighted.frag(method, "z")))(lambda s, d, f=runs[method]: plain_atoms(f(S.lineitem_flags(s, d, weights=uneven))))
    add("ball_carving_rounds_lineitem", line.atoms(line.frag("ball_carving_040", "z")))(lambda s, d: plain_atoms(P.ball_carving(S.lineitem_flags(s, d), 0.4, cap=10)))
    add("center_splitting_rounds_orders")(lambda s, d: P.report(P.center_splitting(S.orders_mixed(s, d), cap=10)))
    add("local_move_rounds_lineitem")(lambda s, d: P.report(P.local_moves(S.lineitem_flags(s, d), cap=10)))

    # comparison tables
    rows = [(n, line.refined("average_merge", "{o}") if n == "local_moves" else line.parts[n]) for n in TABLE_METHODS]
    add("method_table_lineitem", line.table(rows))(lambda s, d: method_table(S.lineitem_flags(s, d)))
    add("method_table_orders")(lambda s, d: method_table(S.orders_mixed(s, d)))
    flags = Proof(f"t AS ({S.DOCUMENT_FLAGS_SQL}), a AS (SELECT {', '.join(S.DOCUMENT_FLAGS)}, count(*) AS cnt, row_number() OVER (ORDER BY {', '.join(c + ' NULLS FIRST' for c in S.DOCUMENT_FLAGS)}) AS i FROM t GROUP BY {', '.join(S.DOCUMENT_FLAGS)})", tuple(S.DOCUMENT_FLAGS), num_of(tuple(S.DOCUMENT_FLAGS)), 2 * len(S.DOCUMENT_FLAGS))
    rows = [(n, flags.refined("average_merge", "{o}") if n == "local_moves" else flags.parts[n]) for n in TABLE_METHODS]
    add("votes_table_documents", flags.table(rows, "(SELECT doc_id AS id, quality AS class FROM labels)"))(lambda s, d: method_table(*S.documents_flags(s, d)))
    by_class = f"""WITH q AS (SELECT f.*, quality AS class FROM ({S.DOCUMENT_FLAGS_SQL}) f JOIN labels ON doc_id = f.id WHERE quality IS NOT NULL),
      m AS (SELECT l.class AS x, r.class AS y, {num_of(tuple(S.DOCUMENT_FLAGS))} AS num FROM q l JOIN q r ON l.id < r.id)
      SELECT 'class' AS method, (SELECT count(DISTINCT class) FROM q) AS k, (SELECT count(*) FROM q) AS n, sum(CASE WHEN x = y THEN num ELSE {flags.den} - num END)::BIGINT AS d2, sum(least(num, {flags.den} - num))::BIGINT AS bound_d2, 0::BIGINT AS minority FROM m"""
    add("votes_class_row_documents", by_class)(lambda s, d: class_row(*S.documents_flags(s, d)))
    add("votes_rivals_documents")(lambda s, d: rival_table(*S.documents_flags(s, d), 0.73, 0.0, (2,)))
    add("mushrooms_table_events")(lambda s, d: method_table(*S.events_class(s, d)).unionByName(class_row(*S.events_class(s, d))))
    add("mushrooms_rivals_events")(lambda s, d: rival_table(*S.events_class(s, d), 0.8, 0.3, (2, 7, 9)))
    add("link_count_documents")(lambda s, d: B.link_count_clusters(S.documents_flags(s, d, missing="as_value")[0], 2, 0.73))
    add("info_loss_documents")(lambda s, d: B.info_loss_clusters(S.documents_flags(s, d, missing="as_value")[0], 2, 0.0))
    add("info_loss_census_sampled")(lambda s, d: P.report(FusionResult("info_loss_clusters", S.star_census(s, d), B.info_loss_clusters(S.star_census(s, d), 2, 1.0, sample=1000))))

    # what a method's output looks like
    docs = proof["documents"]
    found = docs.objects(docs.frag("average_merge", "z"))
    add("confusion_average_merge_documents", f"SELECT toxic AS class, cluster, count(*) AS n FROM ({found}) o JOIN labels ON doc_id = o.id GROUP BY ALL")(
        lambda s, d: M.confusion(P.average_merge(S.documents_missing(s, d)).assignment().join(S.load(s, d, "labels").select(F.col("doc_id").alias("id"), F.col("toxic").alias("class")), "id"), "cluster", "class")
    )
    add("small_clusters_average_merge_documents", _lift_sql(found, tables["documents"][0], docs.cols, 8))(_small_clusters)
    add("distance_to_own_lineitem", f"""{line.base}, {line.frag('average_merge', 'z')}, s AS (SELECT c, sum(cnt) AS size FROM z JOIN a USING (i) GROUP BY c)
      SELECT {', '.join('a.' + c for c in line.cols)}, a.cnt, size::BIGINT AS size, (SELECT coalesce(sum(d.num * d.wy), 0) FROM d JOIN z y ON y.i = d.y WHERE d.x = a.i AND y.c = z.c)::DOUBLE / (size - 1) / {line.den} AS mean_distance
      FROM a JOIN z USING (i) JOIN s USING (c) WHERE size > 1""")(lambda s, d: M.distance_to_own(S.lineitem_flags(s, d), P.average_merge(S.lineitem_flags(s, d)).atoms).filter("size > 1").drop("cluster"))

    # properties that hold of the results, counted by SQL over its own solution
    for n in ("orders", "lineitem"):
        q = proof[n]
        near = f"SELECT count(*) FROM (SELECT sum(d.w * d.num) AS s, sum(d.w) AS n FROM d JOIN z u ON u.i = d.x JOIN z v ON v.i = d.y WHERE u.c < v.c GROUP BY u.c, v.c) WHERE 2 * s < {q.den} * n"
        loose = f"SELECT count(*) FROM (SELECT sum(d.w * d.num) AS s, sum(d.w) + (SELECT sum(a.cnt * (a.cnt - 1)) FROM a JOIN z y USING (i) WHERE y.c = u.c) AS n FROM d JOIN z u ON u.i = d.x JOIN z v ON v.i = d.y WHERE u.c = v.c GROUP BY u.c) WHERE 2 * s > {q.den} * n"
        add(f"average_merge_postcondition_{n}", f"{q.base}, {q.frag('average_merge', 'z')} SELECT (SELECT count(DISTINCT c) FROM z) AS clusters, ({near}) AS near_pairs, ({loose}) AS loose_clusters")(lambda s, d, f=tables[n][2]: _postcondition(f(s, d)))
    for n in ("lineitem", "embedding_bits"):
        q = proof[n]
        moves = f"""SELECT count(*) FROM (SELECT x, min(least(cost, 0)) AS best, max(CASE WHEN own THEN cost END) AS here FROM (
            SELECT o.i AS x, u.c, coalesce(sum(d.wy * (2 * d.num - {q.den})), 0) AS cost, bool_or(u.i = o.i) AS own FROM z o CROSS JOIN z u LEFT JOIN d ON d.x = o.i AND d.y = u.i GROUP BY o.i, u.c) GROUP BY x) WHERE best < here"""
        add(f"local_moves_fixpoint_{n}", f"{q.base}, {q.frag('local_moves_from_one', 'z')} SELECT (SELECT count(DISTINCT c) FROM z) AS clusters, ({moves}) AS improving")(lambda s, d, f=tables[n][2]: _fixpoint(f(s, d)))
    add("triangle_violations_lineitem", f"{line.base} SELECT count(*) AS violations, (SELECT count(*) FROM d WHERE x < y) AS pairs FROM d p JOIN d q ON p.y = q.x JOIN d r ON r.x = p.x AND r.y = q.y WHERE r.num > p.num + q.num")(
        lambda s, d: _triangles(M.pair_distances(S.lineitem_flags(s, d)))
    )
    add("input_metric_orders", _input_metric_sql(tables["orders"][1], atoms_of("orders")))(lambda s, d: _input_metric(S.orders_mixed(s, d)))
    add("bound_below_costs_documents", f"{docs.base}, {', '.join(docs.frag(m, f'z{i}') for i, m in enumerate(('average_merge', 'center_splitting', 'local_moves', 'single_cluster')))} SELECT count(*) AS methods, count(*) FILTER (d2 < {docs.bound()}) AS below FROM (" + " UNION ALL ".join(R.cost(docs.den, f"z{i}", docs.own) for i in range(4)) + ")")(
        lambda s, d: _bound_below(S.documents_missing(s, d))
    )
    add("cluster_distances_lineitem", f"{line.base}, z AS (SELECT i, flag || status AS c FROM a) SELECT u.c AS a, v.c AS b, (sum(d.w * d.num) // 2)::BIGINT AS num, (sum(d.w) * {line.den // 2})::BIGINT AS den FROM d JOIN z u ON u.i = d.x JOIN z v ON v.i = d.y WHERE u.c < v.c GROUP BY ALL HAVING sum(d.w * d.num) < sum(d.w) * {line.den}")(
        _cluster_distances
    )
    add("symmetric_bound_documents", f"{docs.base} SELECT max(greatest(num, {docs.den} - num)) AS num, {docs.den}::BIGINT AS den FROM d WHERE num > 0 AND num < {docs.den}")(lambda s, d: M.symmetric_bound(M.pair_distances(S.documents_missing(s, d))))
    moved = ", ".join(f"CASE WHEN id % 6 = {i} THEN block + {1000 + i} ELSE block END AS c{i}" for i in range(5))
    five = tuple(f"c{i}" for i in range(5))
    add("majority_blocks", f"""WITH o AS (SELECT c_custkey AS id, n_regionkey AS block FROM customer JOIN nation ON c_nationkey = n_nationkey), a AS (SELECT block, {', '.join(five)}, count(*) AS cnt, row_number() OVER () AS i FROM (SELECT block, {moved} FROM o) GROUP BY ALL),
      p AS (SELECT l.cnt * r.cnt AS w, l.block = r.block AS kept, {num_of(five)} AS num FROM a l JOIN a r ON l.i < r.i)
      SELECT (SELECT count(DISTINCT block) FROM o) AS k, (sum(w * CASE WHEN kept THEN num ELSE 10 - num END) = sum(w * least(num, 10 - num)))::INT AS meets_bound FROM p""")(_majority_blocks)

    # sampling
    add("sample_and_assign_documents", _sampled_sql(docs.frag("average_merge", "z"), tables["documents"]))(lambda s, d: P.sample_and_assign(S.documents_missing(s, d), "average_merge", sample=F.col("id") % 10 == 0).assignment())
    add("sample_and_assign_lineitem")(lambda s, d: P.report(P.sample_and_assign(S.lineitem_flags(s, d), "average_merge", 1000)))
    add("sample_curve_events")(lambda s, d: sample_curve(*S.events_class(s, d), (100, 200, 400, 800, 1600)))
    add("census_sample_and_assign")(lambda s, d: census(s, d))

    # points
    for k in (3, 5, 7):
        add(f"kmeans_sweep_blobs_{k}")(lambda s, d, k=k: fused_blobs(s, k))
    add("kmeans_select_k_blobs")(lambda s, d: B.kmeans_select_k(S.planted_blobs(s, 5), list(range(2, 11)), ["x", "y"]))
    add("vanilla_shapes")(lambda s, d: fused_shapes(S.planted_shapes(s).cache(), ["x", "y"], "planted"))
    add("vanilla_embeddings")(lambda s, d: fused_shapes(S.embedding_points(s, d).cache(), ["x", "y"], "label"))
    add("supervised_reference_documents")(lambda s, d: _supervised(s, d))


def _postcondition(labels: LabelTable) -> DataFrame:
    r = P.average_merge(labels)
    sizes = r.atoms.groupBy("cluster").agg(F.sum("cnt").alias("size"))
    near = M.cluster_distances(M.histograms(r.atoms, r.labels.sources, n="cnt"), sizes, r.labels).filter(2 * F.col("num") < F.col("den"))
    own = M.distance_to_own(labels, r.atoms).filter("size > 1").groupBy("cluster", "size").agg(F.sum(F.col("cnt") * F.col("mean_distance")).alias("s")).filter(F.col("s") > F.col("size") * 0.5 + 1e-9)
    return sizes.agg(F.count("*").alias("clusters")).crossJoin(near.agg(F.count("*").alias("near_pairs"))).crossJoin(own.agg(F.count("*").alias("loose_clusters")))


def _fixpoint(labels: LabelTable) -> DataFrame:
    """Improving moves that local_moves left: gains of every atom against the final histograms."""
    r = P.local_moves(labels, "one")
    t = LabelTable(r.atoms.select("atom_id", *labels.sources), "atom_id", labels.sources, labels.weights)
    own = r.atoms.select("atom_id", F.col("cluster").alias("mine"), (F.col("cnt") * labels.total_weight).alias("self"))
    g = M.assignment_costs(t, M.histograms(r.atoms, labels.sources, n="cnt")).join(own, "atom_id")
    g = g.withColumn("gain", F.col("gain") + F.when(F.col("cluster") == F.col("mine"), F.col("self")).otherwise(0))
    best = g.groupBy("atom_id").agg(F.least(F.min("gain"), F.lit(0)).alias("least"), F.min(F.when(F.col("cluster") == F.col("mine"), F.col("gain"))).alias("here"))
    return r.atoms.agg(F.count_distinct("cluster").alias("clusters")).crossJoin(best.filter(F.col("least") < F.col("here")).agg(F.count("*").alias("improving")))


def _triangles(pairs: DataFrame) -> DataFrame:
    return M.triangle_violations(pairs).agg(F.count("*").alias("violations")).crossJoin(pairs.agg(F.count("*").alias("pairs")))


def _input_metric(labels: LabelTable) -> DataFrame:
    """The distances of the inputs as a table of pairs, and how many of their triples break the triangle inequality."""
    m = M.disagreement_matrix(labels).select(F.col("src_a").alias("u"), F.col("src_b").alias("v"), F.col("disagreements").cast(_LONG).alias("num"))
    return m.crossJoin(M.triangle_violations(m).agg(F.count("*").alias("violations")))


def _input_metric_sql(cols: tuple[str, ...], atoms: str) -> str:
    one = " UNION ALL ".join(f"SELECT '{x}' AS u, '{y}' AS v, sum(l.cnt * r.cnt * ((l.{x} = r.{x}) <> (l.{y} = r.{y}))::INT)::BIGINT AS num FROM a l JOIN a r ON l.i < r.i" for i, x in enumerate(cols) for y in cols[i + 1 :])
    return f"WITH {atoms}, m AS ({one}), b AS (SELECT u, v, num FROM m UNION ALL SELECT v, u, num FROM m) SELECT u, v, num, (SELECT count(*) FROM b p JOIN b q ON p.v = q.u JOIN b r ON r.u = p.u AND r.v = q.v WHERE r.num > p.num + q.num) AS violations FROM m"


def _bound_below(labels: LabelTable) -> DataFrame:
    bound = M.majority_bound(labels)
    rows = [P.report(r).select("d2") for r in (P.average_merge(labels), P.center_splitting(labels), P.local_moves(labels), P.single_cluster(labels))]
    return reduce(DataFrame.unionByName, rows).crossJoin(bound).agg(F.count("*").alias("methods"), F.count_if(F.col("d2") < F.col("bound_d2")).alias("below"))


def _cluster_distances(s: SparkSession, d: str) -> DataFrame:
    t = S.lineitem_flags(s, d)
    rows = t.df.withColumn("cluster", F.concat("flag", "status"))
    sizes = rows.groupBy("cluster").agg(F.count("*").alias("size"))
    return M.cluster_distances(M.histograms(rows, t.sources), sizes, t).select("a", "b", F.col("num").cast(_LONG), F.col("den").cast(_LONG))


def _majority_blocks(s: SparkSession, d: str) -> DataFrame:
    """Blocks that are together in most inputs and apart across: merging finds them, and they meet the bound."""
    t = S.majority_blocks(s, d)
    return P.report(P.average_merge(t)).crossJoin(M.majority_bound(t)).select("k", (F.col("d2") == F.col("bound_d2")).cast("int").alias("meets_bound"))


def _small_clusters(s: SparkSession, d: str) -> DataFrame:
    t = S.documents_missing(s, d)
    rows = P.average_merge(t).assignment().join(t.df, "id")
    return M.lift(rows, list(t.sources), max_size=8)


def _lift_sql(found: str, table: str, cols: tuple[str, ...], most: int) -> str:
    long = " UNION ALL ".join(f"SELECT o.cluster, '{c}' AS \"column\", coalesce(t.{c}::VARCHAR, 'missing') AS value FROM o JOIN t USING (id)" for c in cols)
    return f"""WITH o AS MATERIALIZED ({found}), t AS ({table}), e AS ({long}),
      k AS (SELECT cluster, "column", value, count(*) AS n FROM e GROUP BY ALL), s AS (SELECT cluster, count(*) AS size FROM o GROUP BY ALL HAVING count(*) <= {most}),
      w AS (SELECT "column", value, sum(n) AS all_n FROM k GROUP BY ALL)
      SELECT cluster, size, "column", value, n, n / size * (SELECT count(*) FROM o) / all_n AS lift FROM (
        SELECT k.*, s.size, row_number() OVER (PARTITION BY cluster, "column" ORDER BY n DESC, value) AS place FROM k JOIN s USING (cluster)) JOIN w USING ("column", value) WHERE place = 1"""


def _sampled_sql(merge: str, table: tuple) -> str:
    """A sample of one id in ten is merged, other tuples join its clusters or are merged among themselves."""
    sql, cols, _ = table
    c = ", ".join(cols)

    order = ", ".join(f"{x} NULLS FIRST" for x in cols)

    def solve(source: str, cnt: str) -> str:
        atoms = f"a AS (SELECT {c}, {cnt} AS cnt, row_number() OVER (ORDER BY {order}) AS i FROM {source} GROUP BY {c})"
        return f"(WITH RECURSIVE {atoms}, {R.pairs_of_atoms(_num_sql(cols))}, {merge} SELECT {', '.join('a.' + x for x in cols)}, a.cnt, z.c FROM z JOIN a USING (i))"

    same = lambda l, r: " AND ".join(f"{l}.{x} IS NOT DISTINCT FROM {r}.{x}" for x in cols)
    gain = " + ".join(f"CASE WHEN f.{x} IS NULL OR m.{x} IS NULL THEN 0 WHEN f.{x} = m.{x} THEN -1 ELSE 1 END" for x in cols)
    return f"""WITH t AS ({sql}), m AS MATERIALIZED {solve('(SELECT * FROM t WHERE id % 10 = 0)', 'count(*)')},
      f AS (SELECT {c}, count(*) AS cnt, row_number() OVER (ORDER BY {c}) AS i FROM t GROUP BY {c}),
      g AS (SELECT f.i, m.c, sum(m.cnt * ({gain})) AS gain FROM f, m GROUP BY f.i, m.c), b AS (SELECT i, arg_min(c, (gain, c)) AS c FROM g GROUP BY i HAVING min(gain) < 0),
      placed AS (SELECT f.*, coalesce(m.c, b.c) AS c FROM f LEFT JOIN m ON {same('f', 'm')} LEFT JOIN b ON b.i = f.i),
      rest AS MATERIALIZED {solve('(SELECT * FROM placed WHERE c IS NULL)', 'any_value(cnt)')},
      named AS (SELECT {c}, 's' || c AS k FROM placed WHERE c IS NOT NULL UNION ALL SELECT {c}, 'r' || c FROM rest)
      SELECT t.id, min(t.id) OVER (PARTITION BY k) AS cluster FROM t JOIN named ON {same('t', 'named')}"""


def _num_sql(cols: tuple[str, ...]) -> str:
    return "(" + " + ".join(f"CASE WHEN l.{c} IS NULL OR r.{c} IS NULL THEN 1 WHEN l.{c} = r.{c} THEN 0 ELSE 2 END" for c in cols) + ")"


def _supervised(s: SparkSession, d: str) -> DataFrame:
    labels, classes = S.documents_flags(s, d)
    known = labels.df.join(classes.filter("class is not null"), "id")
    got = B.supervised_reference(known, list(labels.sources), "class")
    return s.createDataFrame([(k, float(v)) for k, v in sorted(got.items())], "classifier string, error_percent double")


__all__ = ["Proof", "census", "class_row", "collapse", "fused_blobs", "fused_shapes", "method_table", "plain_atoms", "register", "rival_table", "sample_curve"]
