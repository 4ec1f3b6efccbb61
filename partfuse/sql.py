"""SQL surface: label tables, atoms, histograms and assignments as views, SQL text for the measures, and a table function."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .model import FusionResult, LabelTable
from .operators import measures
from .operators.atoms import collapse, numbered


def create_views(labels: LabelTable, result: FusionResult | None = None, prefix: str = "pf") -> list[str]:
    """Temporary views <prefix>_labels and <prefix>_atoms, and with a result <prefix>_assigned, <prefix>_hist and <prefix>_assignment (if there is an id)."""
    views = {"labels": labels.df, "atoms": collapse(labels)}
    if result is not None:
        views |= {"assigned": result.atoms, "hist": measures.histograms(result.atoms.filter("not split"), labels.sources, n="cnt")}
        if labels.id_col:
            views["assignment"] = result.assignment()
    for name, df in views.items():
        df.createOrReplaceTempView(f"{prefix}_{name}")
    return [f"{prefix}_{name}" for name in views]


def disagreements_sql(table: str, a: str, b: str) -> str:
    """Unordered pairs of rows on which two columns disagree, where both are known."""
    return f"""
        SELECT CAST((sum(CASE level WHEN 0 THEN -2 WHEN 3 THEN 0 ELSE 1 END * CAST(n AS DECIMAL(19,0)) * n)) / 2 AS DECIMAL(38,0)) AS disagreements
        FROM (SELECT count(*) AS n, grouping_id(`{a}`, `{b}`) AS level FROM {table} WHERE `{a}` IS NOT NULL AND `{b}` IS NOT NULL
              GROUP BY GROUPING SETS ((`{a}`, `{b}`), (`{a}`), (`{b}`), ()))"""


def impurity_sql(table: str, cluster: str, label: str) -> str:
    """Rows with a class, rows outside their cluster's majority class, and their share in percent."""
    return f"""
        SELECT sum(s) AS n, sum(s - m) AS minority, 100.0D * sum(s - m) / sum(s) AS impurity
        FROM (SELECT sum(n) AS s, max(n) AS m FROM (SELECT `{cluster}` AS c, `{label}` AS l, count(*) AS n FROM {table} WHERE `{label}` IS NOT NULL GROUP BY ALL) GROUP BY c)"""


def confusion_sql(table: str, cluster: str, label: str) -> str:
    """Class by cluster, with totals of each class and of all."""
    return f"SELECT `{label}` AS class, `{cluster}` AS cluster, count(*) AS n FROM {table} GROUP BY ROLLUP (`{label}`, `{cluster}`)"


class SetPartitions:
    """Every partition of n objects (at most nine), a row for each object: partition, object, cluster."""

    def eval(self, n: int):
        from .operators.kernels import partitions

        if n > 9:
            raise ValueError("at most nine objects")
        for i, labels in enumerate(partitions(n)):
            for v, c in enumerate(labels):
                yield i, v + 1, c


def register_functions(spark: SparkSession) -> None:
    """set_partitions(n) as a table function."""
    spark.udtf.register("set_partitions", F.udtf(SetPartitions, returnType="partition int, object int, cluster int"))


def optimum_by_sql(spark: SparkSession, labels: LabelTable) -> DataFrame:
    """The least total of numerators over all partitions of at most nine objects, by enumeration in SQL: d2 and how many partitions reach it.

    Without an id column the tuples (at most nine, with complete labels) are partitioned, each with all of its rows.
    """
    register_functions(spark)
    level = "object" if labels.id_col else "atom"
    ids = labels.df.select(F.col(labels.id_col).alias("id")) if labels.id_col else numbered(labels).select(F.col("atom_id").alias("id"))
    if not labels.id_col and labels.df.filter(" or ".join(f"`{s}` is null" for s in labels.sources)).limit(1).count():
        raise ValueError("copies with a missing label may part: give an id column")
    measures.pair_distances(labels, level).createOrReplaceTempView("pf_pairs")
    ids.createOrReplaceTempView("pf_ids")
    n = ids.count()
    return spark.sql(f"""
        WITH p AS (SELECT * FROM set_partitions({n})), o AS (SELECT id, row_number() OVER (ORDER BY id) AS object FROM pf_ids),
        m AS (SELECT p.partition, o.id, p.cluster FROM p JOIN o USING (object)),
        c AS (SELECT u.partition, sum(CAST(wu * wv AS DECIMAL(19,0)) * CASE WHEN u.cluster = v.cluster THEN num ELSE den - num END) AS d2 FROM pf_pairs JOIN m u ON u.id = pf_pairs.u JOIN m v ON v.id = pf_pairs.v AND v.partition = u.partition GROUP BY u.partition)
        SELECT d2, count(*) AS partitions FROM c GROUP BY d2 ORDER BY d2 LIMIT 1""")
