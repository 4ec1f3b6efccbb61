"""Atoms: all objects with the same label tuple, with their number (rewrite R1: methods see tuples, not rows)."""

from __future__ import annotations

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..model import FusionResult, LabelTable


def collapse(labels: LabelTable) -> DataFrame:
    """(labels, cnt): one shuffle on the label tuple after partial counts."""
    return labels.df.groupBy(*labels.sources).agg(F.count("*").alias("cnt"))


def numbered(labels: LabelTable, atoms: DataFrame | None = None) -> DataFrame:
    """atoms with atom_id 0.. in the order of the label tuples.  For atoms of a checked number only: the order is global."""
    atoms = collapse(labels) if atoms is None else atoms
    order = [F.col(s).asc_nulls_first() for s in labels.sources]
    return atoms.withColumn("atom_id", (F.row_number().over(Window.orderBy(*order)) - 1).cast("long"))


def hashed_atoms(labels: LabelTable) -> DataFrame:
    """Atoms with ids that need no global order: a 64-bit hash of the tuple, made unique by a count within equal hashes."""
    atoms = collapse(labels)
    key = F.xxhash64(*(F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")) for s in labels.sources))
    w = Window.partitionBy("__h").orderBy(*(F.col(s).asc_nulls_first() for s in labels.sources))
    return atoms.withColumn("__h", key).withColumn("atom_id", F.col("__h") + F.row_number().over(w) - 1).drop("__h")


def same_labels(left: DataFrame, right: DataFrame, sources: tuple[str, ...]):
    """Null-safe equality of label tuples."""
    cond = F.lit(True)
    for s in sources:
        cond = cond & left[s].eqNullSafe(right[s])
    return cond


def expand(result: FusionResult) -> DataFrame:
    """(id, cluster) of every object; a cluster is named by its least id.  Members of a split atom are singletons."""
    labels = result.labels
    left = labels.df
    right = result.atoms.select(*(F.col(s).alias("__" + s) for s in labels.sources), "cluster", "split")
    cond = F.lit(True)
    for s in labels.sources:
        cond = cond & left[s].eqNullSafe(F.col("__" + s))
    rows = left.join(right, cond).select(F.col(labels.id_col).alias("id"), "cluster", "split")
    named = rows.filter("not split").groupBy("cluster").agg(F.min("id").alias("least"))
    return rows.join(named, "cluster", "left").select("id", F.when(F.col("split"), F.col("id")).otherwise(F.col("least")).alias("cluster"))
