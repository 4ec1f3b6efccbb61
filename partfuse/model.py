"""The data model: a table of labels, one column per input clustering, with weights and a policy for missing labels."""

from __future__ import annotations

from dataclasses import dataclass, field, replace
from decimal import Decimal
from math import lcm

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .functions import MISSING_POLICIES


@dataclass(frozen=True)
class LabelTable:
    """A wide label table.  ``id_col`` may be None: methods then work on label tuples alone."""

    df: DataFrame
    id_col: str | None
    sources: tuple[str, ...]
    weights: tuple[int, ...]
    scale: int = 1  # weights were multiplied by this to become integers
    missing: str = "expected"

    @property
    def total_weight(self) -> int:
        return sum(self.weights)

    @property
    def den(self) -> int:
        return 2 * self.total_weight

    def meta(self) -> DataFrame:
        """src, weight, k, n_missing."""
        rows = [F.struct(F.lit(s).alias("src"), F.lit(Decimal(w) / self.scale).cast("decimal(18,6)").alias("weight"), F.count_distinct(F.col(s)).alias("k"), F.count_if(F.col(s).isNull()).alias("n_missing")) for s, w in zip(self.sources, self.weights, strict=True)]
        return self.df.agg(F.array(*rows).alias("r")).select(F.inline("r"))

    def long(self) -> DataFrame:
        """(id, src, label) with labels as text; missing ones are left out."""
        keep = [self.id_col] if self.id_col else []
        entries = F.array(*(F.struct(F.lit(s).alias("src"), F.col(s).cast("string").alias("label")) for s in self.sources))
        return self.df.select(*keep, F.inline(entries)).filter("label is not null")


def _integers(weights: list) -> tuple[tuple[int, ...], int]:
    parts = [Decimal(str(w)) for w in weights]
    if any(p <= 0 for p in parts):
        raise ValueError("weights must be positive")
    scale = lcm(*(p.as_integer_ratio()[1] for p in parts))
    return tuple(int(p * scale) for p in parts), scale


def labels_from_columns(df: DataFrame, id_col: str | None, cols: list[str], weights: dict[str, float] | None = None, missing: str = "expected") -> LabelTable:
    """Columns of a table as clusterings (B1); only the id and the label columns are read."""
    if missing not in MISSING_POLICIES:
        raise ValueError(f"missing must be one of {MISSING_POLICIES}")
    if not cols:
        raise ValueError("at least one input is needed")
    w, scale = _integers([(weights or {}).get(c, 1) for c in cols])
    return LabelTable(df.select(*([id_col] if id_col else []), *cols), id_col, tuple(cols), w, scale, missing)


def replicate(labels: LabelTable, copies: dict[str, int]) -> LabelTable:
    """Copies of inputs in place of weights."""
    extra = {f"{s}__{i}": F.col(s) for s, n in copies.items() for i in range(1, n)}
    return replace(labels, df=labels.df.withColumns(extra), sources=(*labels.sources, *extra), weights=(*labels.weights, *(1 for _ in extra)))


def add_hierarchy(labels: LabelTable, src: str, mapping: DataFrame, name: str, weight: int = 1, max_rows: int = 1_000_000) -> LabelTable:
    """A coarser clustering of one input by a mapping (value, coarser value) (B4); it is broadcast only up to max_rows rows."""
    key, value = mapping.columns[:2]
    m = mapping.select(F.col(key).alias("__k"), F.col(value).alias(name)).dropDuplicates(["__k"])
    if mapping.limit(max_rows + 1).count() <= max_rows:
        m = F.broadcast(m)
    df = labels.df.join(m, F.col(src) == F.col("__k"), "left").drop("__k")
    return replace(labels, df=df, sources=(*labels.sources, name), weights=(*labels.weights, weight * labels.scale))


def bin_numeric(df: DataFrame, col: str, how: str = "quantile", k: int = 10, name: str | None = None, seed: int = 1) -> DataFrame:
    """A numeric column as a clustering of k bins (B5): quantile, width, log or kmeans."""
    name, x = name or f"{col}_bin", F.col(col)
    if how == "log":
        return df.withColumn(name, F.when(x > 0, F.floor(F.log10(x))).otherwise(F.when(x.isNotNull(), -1)).cast("int"))
    if how == "kmeans":
        from pyspark.ml.clustering import KMeans
        from pyspark.ml.feature import VectorAssembler

        known = VectorAssembler(inputCols=[col], outputCol="__v", handleInvalid="skip").transform(df)
        centres = sorted(float(c[0]) for c in KMeans(k=k, seed=seed, featuresCol="__v").fit(known).clusterCenters())
        cuts = [(a + b) / 2 for a, b in zip(centres, centres[1:], strict=False)]
    elif how == "width":
        low, high = df.agg(F.min(x), F.max(x)).first()
        cuts = [] if low is None or low == high else [low + (high - low) * i / k for i in range(1, k)]
    elif how == "quantile":
        cuts = sorted(set(df.agg(F.percentile_approx(x, [i / k for i in range(1, k)], 10_000)).first()[0] or []))
    else:
        raise ValueError("how must be quantile, width, log or kmeans")
    case: Column = sum((F.when(x >= c, 1).otherwise(0) for c in cuts), F.lit(0))
    return df.withColumn(name, F.when(x.isNotNull(), case))


def cluster_groups(df: DataFrame, id_col: str, groups: dict[str, list[str]], k: int = 8, seed: int = 1) -> LabelTable:
    """One k-means clustering for each vertical group of numeric columns."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    for name, cols in groups.items():
        df = VectorAssembler(inputCols=cols, outputCol="__v").transform(df)
        df = KMeans(k=k, seed=seed, featuresCol="__v", predictionCol=name).fit(df).transform(df).drop("__v")
    return labels_from_columns(df, id_col, list(groups))


def federate(sites: dict[str, LabelTable], salt: str) -> LabelTable:
    """Label columns held by several sites (B9): a site shows only salted codes; an object that a site lacks has missing labels.

    Weights keep their proportions over all sites; the sites must agree on the policy for missing labels.
    """
    policies = {t.missing for t in sites.values()}
    if len(policies) > 1:
        raise ValueError(f"sites differ in their policy for missing labels: {sorted(policies)}")
    scale = lcm(*(t.scale for t in sites.values()))
    out, names, weights = None, [], []
    for site, t in sites.items():
        cols = {s: f"{site}__{s}" for s in t.sources}
        codes = t.df.select(F.col(t.id_col).alias("id"), *(F.when(F.col(s).isNotNull(), F.sha2(F.concat_ws("|", F.lit(salt), F.lit(c), F.col(s).cast("string")), 256)).alias(c) for s, c in cols.items()))
        out = codes if out is None else out.join(codes, "id", "full")
        names += cols.values()
        weights += [w * (scale // t.scale) for w in t.weights]
    return LabelTable(out, "id", tuple(names), tuple(weights), scale, policies.pop())


def encode(labels: LabelTable) -> tuple[LabelTable, DataFrame]:
    """Integer codes (order of the labels' text, from 1, by source) and the dictionary (src, label, code) (B2)."""
    from pyspark.sql import Window

    dictionary = labels.long().select("src", "label").distinct().withColumn("code", F.dense_rank().over(Window.partitionBy("src").orderBy("label")))
    df = labels.df
    for s in labels.sources:
        one = dictionary.filter(F.col("src") == s).select(F.col("label").alias("__l"), F.col("code").alias("__c"))
        df = df.join(one, F.col(s).cast("string") == F.col("__l"), "left").drop("__l", s).withColumnRenamed("__c", s)
    return replace(labels, df=df.select(*([labels.id_col] if labels.id_col else []), *labels.sources)), dictionary


def validate(labels: LabelTable) -> DataFrame:
    """rows, distinct and null ids; a valid table has as many distinct ids as rows."""
    ident = F.col(labels.id_col) if labels.id_col else F.lit(None)
    return labels.df.agg(F.count("*").alias("n_rows"), F.count_distinct(ident).alias("n_ids"), F.count_if(ident.isNull()).alias("null_ids"))


def describe_inputs(labels: LabelTable) -> DataFrame:
    """src, k, n_missing, max_share and entropy (nats) of every input."""
    counts = labels.long().groupBy("src", "label").count()
    n = labels.df.agg(F.count("*").alias("n"))
    per = counts.groupBy("src").agg(F.count("*").alias("k"), F.sum("count").alias("present"), F.max("count").alias("top"), F.sum(F.col("count") * F.log("count")).alias("s"))
    return per.crossJoin(F.broadcast(n)).select("src", "k", (F.col("n") - F.col("present")).alias("n_missing"), (F.col("top") / F.col("present")).alias("max_share"), (F.log("present") - F.col("s") / F.col("present")).alias("entropy"))


@dataclass
class FusionResult:
    """assignment: (atom_id, labels, cnt, cluster, split), cluster a BIGINT; log: rounds of the method; labels: what was fused."""

    method: str
    labels: LabelTable
    atoms: DataFrame
    log: list[tuple] = field(default_factory=list)

    def assignment(self) -> DataFrame:
        from .operators.atoms import expand

        return expand(self)
