"""Tables: the given star schema, the label tables of the experiments, and planted data."""

from __future__ import annotations

import random

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import LabelTable, labels_from_columns


def load(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def write_assignment(df: DataFrame, path: str, buckets: int = 16) -> None:
    """An assignment as parquet, partitioned by a hash of the id."""
    df.withColumn("bucket", F.pmod(F.xxhash64("id"), F.lit(buckets)).cast("int")).write.mode("overwrite").partitionBy("bucket").parquet(path)


# --- label tables ------------------------------------------------------------------------------------------------------


def orders_mixed(spark: SparkSession, sf_dir: str, **kwargs) -> LabelTable:
    o = load(spark, sf_dir, "orders")
    df = o.select(F.col("o_orderkey").alias("id"), F.col("o_orderstatus").alias("status"), F.col("o_orderpriority").alias("priority"), F.year("o_orderdate").alias("y"), F.quarter("o_orderdate").alias("q"))
    return labels_from_columns(df, "id", ["status", "priority", "y", "q"], **kwargs)


def customer_hier(spark: SparkSession, sf_dir: str, **kwargs) -> LabelTable:
    nation = F.broadcast(load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"))  # 25 rows
    c = load(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey"), "left")
    df = c.select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("segment"), F.col("c_nationkey").alias("nation"), F.col("n_regionkey").alias("region"), F.floor(F.col("c_acctbal") / 2000).alias("balance"))
    return labels_from_columns(df, "id", ["segment", "nation", "region", "balance"], **kwargs)


def lineitem_flags(spark: SparkSession, sf_dir: str, **kwargs) -> LabelTable:
    li = load(spark, sf_dir, "lineitem")
    df = li.select(F.col("l_returnflag").alias("flag"), F.col("l_linestatus").alias("status"), (F.col("l_quantity") <= 25).cast("int").alias("qty"), (F.col("l_discount") <= 0.05).cast("int").alias("disc"), (F.col("l_tax") <= 0.04).cast("int").alias("tax"))
    return labels_from_columns(df, None, ["flag", "status", "qty", "disc", "tax"], **kwargs)


def events_cat(spark: SparkSession, sf_dir: str, **kwargs) -> LabelTable:
    e = load(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("int")
    df = e.select(F.col("event_id").alias("id"), F.col("event_type").alias("kind"), F.dayofweek("ts").alias("day"), F.floor(F.hour("ts") / 6).alias("part"), F.floor(k / 25).alias("kb"), F.floor(F.col("value") / 100).alias("vb"))
    return labels_from_columns(df, "id", ["kind", "day", "part", "kb", "vb"], **kwargs)


def events_class(spark: SparkSession, sf_dir: str, **kwargs) -> tuple[LabelTable, DataFrame]:
    """The class-free labels of events, and (id, class)."""
    e = load(spark, sf_dir, "events")
    k = F.get_json_object("props", "$.k").cast("int")
    df = e.select(F.col("event_id").alias("id"), F.dayofweek("ts").alias("day"), F.floor(F.hour("ts") / 6).alias("part"), F.floor(k / 25).alias("kb"), F.floor(F.col("value") / 100).alias("vb"), (F.col("user_id") % 7).alias("user7"))
    return labels_from_columns(df, "id", ["day", "part", "kb", "vb", "user7"], **kwargs), e.select(F.col("event_id").alias("id"), F.col("event_type").alias("class"))


def documents_missing(spark: SparkSession, sf_dir: str, **kwargs) -> LabelTable:
    d = load(spark, sf_dir, "documents").select("doc_id", "lang", "n_chars")
    j = d.join(load(spark, sf_dir, "labels"), "doc_id", "left")
    df = j.select(F.col("doc_id").alias("id"), "lang", F.floor(F.log10("n_chars")).cast("int").alias("size"), "quality", "toxic")
    return labels_from_columns(df, "id", ["lang", "size", "quality", "toxic"], **kwargs)


#: Marks that a text holds or lacks, by feature.
_MARKS = {"has_pipe": "|", "has_at": "@", "has_hash": "#", "has_percent": "%", "has_shout": "!", "has_newline": "\n", "has_accent": "é", "has_license": "icense"}
DOCUMENT_FLAGS = [*_MARKS, "has_digit", "ends_period", "is_long", "is_english", "in_capitals"]
_CONTAINS = {k: ("contains(text, chr(10))" if v == "\n" else f"contains(text, '{v}')") for k, v in _MARKS.items()}
_FLAG_SQL = _CONTAINS | {"has_digit": "regexp_matches(text, '[0-9]')", "ends_period": "suffix(text, '.')", "is_long": "n_chars > 500", "is_english": "lang = 'en'", "in_capitals": "length(regexp_replace(text, '[^A-Z]', '', 'g')) > 0.2 * n_chars"}
DOCUMENT_FLAGS_SQL = "SELECT doc_id AS id, " + ", ".join(f"CASE WHEN n_chars >= 20 THEN ({v})::INT END AS {k}" for k, v in _FLAG_SQL.items()) + " FROM documents"


def documents_flags(spark: SparkSession, sf_dir: str, **kwargs) -> tuple[LabelTable, DataFrame]:
    """Yes-or-no features of texts, unknown for very short ones, and (id, class) with quality as the class."""
    d = load(spark, sf_dir, "documents")
    t = F.col("text")
    f = {name: t.contains(mark) for name, mark in _MARKS.items()}
    f |= {"has_digit": t.rlike("[0-9]"), "ends_period": t.endswith("."), "is_long": F.col("n_chars") > 500, "is_english": F.col("lang") == "en", "in_capitals": F.regexp_count(t, F.lit("[A-Z]")) > 0.2 * F.col("n_chars")}
    df = d.select(F.col("doc_id").alias("id"), *(F.when(F.col("n_chars") >= 20, v.cast("int")).alias(k) for k, v in f.items()))
    return labels_from_columns(df, "id", DOCUMENT_FLAGS, **kwargs), load(spark, sf_dir, "labels").select(F.col("doc_id").alias("id"), F.col("quality").alias("class"))


def embedding_points(spark: SparkSession, sf_dir: str) -> DataFrame:
    """id, x, y, label: the first two coordinates of the embeddings."""
    return load(spark, sf_dir, "embeddings").select(F.col("vec_id").alias("id"), F.col("embedding")[0].cast("double").alias("x"), F.col("embedding")[1].cast("double").alias("y"), "label")


def embedding_bits(spark: SparkSession, sf_dir: str, bits: int = 8, **kwargs) -> LabelTable:
    e = load(spark, sf_dir, "embeddings")
    df = e.select(F.col("vec_id").alias("id"), *((F.col("embedding")[i] >= 0).cast("int").alias(f"b{i}") for i in range(bits)))
    return labels_from_columns(df, "id", [f"b{i}" for i in range(bits)], **kwargs)


def star_census(spark: SparkSession, sf_dir: str, **kwargs) -> LabelTable:
    """Eight nominal columns over the joined star, without an id."""
    return labels_from_columns(_star(spark, sf_dir), None, CENSUS, **kwargs)


def star_census_class(spark: SparkSession, sf_dir: str, **kwargs) -> tuple[LabelTable, DataFrame]:
    """The same, and the rows of (labels, class): whether the discount is at least 0.05."""
    j = _star(spark, sf_dir)
    return labels_from_columns(j, None, CENSUS, **kwargs), j.select(*CENSUS, "class")


CENSUS = ["l_returnflag", "l_linestatus", "o_orderpriority", "o_orderstatus", "c_mktsegment", "n_regionkey", "p_type", "p_brand"]


def _star(spark: SparkSession, sf_dir: str) -> DataFrame:
    li = load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_returnflag", "l_linestatus", (F.col("l_discount") >= 0.05).cast("int").alias("class"))
    o = load(spark, sf_dir, "orders").select("o_orderkey", "o_custkey", "o_orderpriority", "o_orderstatus")
    c = load(spark, sf_dir, "customer").select("c_custkey", "c_mktsegment", "c_nationkey")
    n = load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    p = load(spark, sf_dir, "part").select("p_partkey", "p_type", "p_brand")
    return li.join(o, F.col("l_orderkey") == F.col("o_orderkey")).join(c, F.col("o_custkey") == F.col("c_custkey")).join(n, F.col("c_nationkey") == F.col("n_nationkey")).join(p, F.col("l_partkey") == F.col("p_partkey"))


# --- worked example and planted data -----------------------------------------------------------------------------------


def fig_example(spark: SparkSession, **kwargs) -> LabelTable:
    """Six objects and three inputs."""
    # fixed values: the worked example
    rows = [(1, 1, 1, 1), (2, 1, 2, 2), (3, 2, 1, 1), (4, 2, 2, 2), (5, 3, 3, 3), (6, 3, 4, 3)]
    return labels_from_columns(spark.createDataFrame(rows, "id long, c1 int, c2 int, c3 int"), "id", ["c1", "c2", "c3"], **kwargs)


#: The inputs of the worked example over the six pairs of flag and status.
EXAMPLE_SQL = """SELECT CASE l_returnflag WHEN 'A' THEN 1 WHEN 'N' THEN 2 ELSE 3 END AS c1, CASE WHEN l_linestatus = 'F' THEN 1 ELSE 2 END + CASE WHEN l_returnflag = 'R' THEN 2 ELSE 0 END AS c2,
  CASE WHEN l_returnflag = 'R' THEN 3 WHEN l_linestatus = 'F' THEN 1 ELSE 2 END AS c3 FROM lineitem"""


def lineitem_example(spark: SparkSession, sf_dir: str) -> LabelTable:
    """The worked example on lineitem: its six tuples are the pairs of flag and status, each with all of its rows."""
    flag, status = F.col("l_returnflag"), F.col("l_linestatus")
    side = F.when(status == "F", 1).otherwise(2)
    c1 = F.when(flag == "A", 1).when(flag == "N", 2).otherwise(3)
    df = load(spark, sf_dir, "lineitem").select(c1.alias("c1"), (side + F.when(flag == "R", 2).otherwise(0)).alias("c2"), F.when(flag == "R", 3).otherwise(side).alias("c3"))
    return labels_from_columns(df, None, ["c1", "c2", "c3"])


def _customer_regions(spark: SparkSession, sf_dir: str) -> DataFrame:
    nation = F.broadcast(load(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey"))  # 25 rows
    return load(spark, sf_dir, "customer").join(nation, F.col("c_nationkey") == F.col("n_nationkey")).select(F.col("c_custkey").alias("id"), F.col("n_regionkey").cast("long").alias("block"))


def tight_instance(spark: SparkSession, sf_dir: str, m: int) -> tuple[LabelTable, DataFrame]:
    """Customers of the first m regions; input i shatters region i and keeps the others whole.  With (id, labels, block)."""
    names = [f"c{i}" for i in range(m)]
    df = _customer_regions(spark, sf_dir).filter(F.col("block") < m).select("id", "block", *(F.when(F.col("block") == i, F.col("id") + 1000).otherwise(F.col("block")).alias(c) for i, c in enumerate(names)))
    return labels_from_columns(df, "id", names), df


def random_centres(k_star: int, seed: int, apart: float = 0.2) -> list[tuple[float, float]]:
    """Centres drawn at random in the unit square; one nearer than ``apart`` to another is drawn again, so that groups don't melt into one."""
    rnd = random.Random(1000 * k_star + seed)
    out: list[tuple[float, float]] = []
    while len(out) < k_star:
        c = (rnd.random(), rnd.random())
        if all((c[0] - x) ** 2 + (c[1] - y) ** 2 >= apart**2 for x, y in out):
            out.append(c)
    return out


def planted_blobs(spark: SparkSession, k_star: int = 5, per: int = 100, noise: float = 0.2, seed: int = 1, spread: float = 0.03, centres: list[tuple[float, float]] | None = None) -> DataFrame:
    """id, x, y, planted: Gaussian groups around k_star centres, at random in the unit square unless given, and a share of uniform noise (planted = -1).

    Scales with ``per``.
    """
    n = k_star * per
    total = n + int(noise * n)
    at = centres or random_centres(k_star, seed)
    inside, group = F.col("id") < n, F.col("id") % k_star
    pick = lambda i: F.element_at(F.array(*(F.lit(c[i]) for c in at)), (group + 1).cast("int"))
    x = F.when(inside, pick(0) + spread * F.randn(seed)).otherwise(F.rand(seed + 1))
    y = F.when(inside, pick(1) + spread * F.randn(seed + 2)).otherwise(F.rand(seed + 3))
    return spark.range(total).select("id", x.alias("x"), y.alias("y"), F.when(inside, group.cast("int")).otherwise(-1).alias("planted"))


def majority_blocks(spark: SparkSession, sf_dir: str, size: int = 6, m: int = 5) -> LabelTable:
    """Customers, with a block for each region: together in most inputs and apart from other blocks in all; input i moves those whose key is i modulo size."""
    df = _customer_regions(spark, sf_dir)
    moved = lambda i: F.when(F.col("id") % size == i, F.col("block") + 1000 + i).otherwise(F.col("block"))
    return labels_from_columns(df.select("id", *(moved(i).alias(f"c{i}") for i in range(m))), "id", [f"c{i}" for i in range(m)])


def planted_shapes(spark: SparkSession, n: int = 800, seed: int = 1) -> DataFrame:
    """id, x, y, planted: seven groups of uneven size and spread, two of them joined by a bridge."""
    centres = [(0.2, 0.2, 0.05), (0.5, 0.2, 0.05), (0.8, 0.2, 0.03), (0.2, 0.7, 0.08), (0.55, 0.6, 0.04), (0.85, 0.6, 0.03), (0.7, 0.88, 0.03)]
    shares = [0.2, 0.2, 0.08, 0.25, 0.1, 0.1, 0.07]
    edges = [sum(shares[: i + 1]) for i in range(7)]
    at = (F.col("id") + 0.5) / n
    group = sum((F.when(at > e, 1).otherwise(0) for e in edges[:-1]), F.lit(0))
    pick = lambda i: F.element_at(F.array(*(F.lit(c[i]) for c in centres)), group + 1)
    bridge = (group == 0) & (F.col("id") % 12 == 0)
    x = F.when(bridge, 0.2 + 0.3 * F.rand(seed + 5)).otherwise(pick(0) + pick(2) * F.randn(seed))
    y = F.when(bridge, 0.2 + 0.01 * F.randn(seed + 6)).otherwise(pick(1) + pick(2) * F.randn(seed + 2))
    return spark.range(n).select("id", x.alias("x"), y.alias("y"), group.alias("planted"))
