"""Baselines: point clusterings (linkages, k-means), link counts, and information loss."""

from __future__ import annotations

from dataclasses import replace
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import BooleanType, LongType, StructField, StructType

from ..model import LabelTable, labels_from_columns
from ..plans import DENSE_CAP
from . import kernels
from .atoms import collapse, numbered
from .measures import near_pairs
from .methods import codes_of
from .rounds import shared_table

#: So many summaries keep the losses of all pairs (288 MB); more are slower, not refused.
LOSS_TABLE = 6000
LINKAGES = ("single", "complete", "average", "ward")


def linkage(points: DataFrame, method: str, k: int, features: list[str], id_col: str = "id", cap: int = DENSE_CAP) -> DataFrame:
    """(id, label) of a linkage cut at k clusters (C1 to C4), in one task; beyond cap points without their pairs, with the same result where no distances tie."""
    if points.limit(cap + 1).count() > cap:
        return _linkage_of_many(points, method, k, features, id_col)

    def run(batches):
        t = pa.Table.from_batches(list(batches))
        ids = np.asarray(t.column(0).combine_chunks())
        x = np.stack([np.asarray(t.column(1 + i).combine_chunks()) for i in range(len(features))], axis=1)
        order = np.argsort(ids)
        owner = kernels.linkage(x[order], method, k)
        yield pa.RecordBatch.from_arrays([pa.array(ids[order]), pa.array(owner.astype(np.int32))], names=["id", "label"])

    return points.select(F.col(id_col).cast("long").alias("id"), *(F.col(f).cast("double") for f in features)).coalesce(1).mapInArrow(run, "id long, label int")


def _linkage_of_many(points: DataFrame, method: str, k: int, features: list[str], id_col: str) -> DataFrame:
    """Copies of a point are merged first, at distance 0; then its distinct places in one task, whose memory grows with their number and whose time with its square."""
    named = [f"__x{i}" for i in range(len(features))]
    rows = points.select(F.col(id_col).cast("long").alias("id"), *(F.col(f).cast("double").alias(x) for f, x in zip(features, named, strict=True)))
    places = rows.groupBy(*named).agg(F.min("id").alias("least"), F.count("*").alias("copies"))

    def run(batches):
        t = pa.Table.from_batches(list(batches))
        if not t.num_rows:
            return
        t = t.sort_by("least")
        x = np.stack([np.asarray(t.column(c).combine_chunks()) for c in named], axis=1)
        owner = kernels.linkage_of_many(x, np.asarray(t.column("copies").combine_chunks()), method, k)
        yield from t.append_column("label", pa.array(owner.astype(np.int32))).combine_chunks().to_batches()

    kinds = {"least": "long", "copies": "long", "label": "int"}
    solved = places.coalesce(1).mapInArrow(run, ", ".join(f"{c} {kinds.get(c, 'double')}" for c in (*places.columns, "label")))
    out = rows.join(solved, named).select("id", "label")
    missing = k - places.limit(k).count()
    if missing > 0:  # fewer places than clusters: the last copies stay alone, as the dense form leaves them
        alone = rows.join(places, named).filter("id <> least").orderBy(F.desc("least"), F.desc("id")).limit(missing).select("id").collect()
        own = F.element_at(F.create_map(*(F.lit(v) for i, r in enumerate(alone) for v in (r["id"], -1 - i))), F.col("id")) if alone else F.lit(None)
        out = out.withColumn("label", F.coalesce(own, F.col("label")).cast("int"))
    return out


def kmeans_sweep(points: DataFrame, ks: range | list[int], features: list[str], id_col: str = "id", seed: int = 1, max_iter: int = 20) -> DataFrame:
    """points with a column km<k> for each k (B8, C5): one cached vector column, fits side by side, predictions by chained transforms, no joins."""
    from concurrent.futures import ThreadPoolExecutor

    from pyspark.ml.clustering import KMeans
    from pyspark.ml.feature import VectorAssembler

    v = VectorAssembler(inputCols=features, outputCol="__v").transform(points).cache()
    v.count()
    with ThreadPoolExecutor(4) as pool:
        models = list(pool.map(lambda k: KMeans(k=k, seed=seed, maxIter=max_iter, featuresCol="__v", predictionCol=f"km{k}").fit(v), ks))
    out = v
    for m in models:
        out = m.transform(out)
    return out.drop("__v")


def vanilla_inputs(points: DataFrame, features: list[str], k: int = 7, algos: tuple[str, ...] = (*LINKAGES, "kmeans"), id_col: str = "id", seed: int = 1) -> LabelTable:
    """One label column for each vanilla algorithm."""
    out = points.select(F.col(id_col).cast("long").alias("id"))
    for a in algos:
        if a == "kmeans":
            one = kmeans_sweep(points.select(F.col(id_col).cast("long").alias("id"), *features), [k], features, "id", seed).select("id", F.col(f"km{k}").alias(a))
        else:
            one = linkage(points, a, k, features, id_col).withColumnRenamed("label", a)
        out = out.join(one, "id")
    # a table, so that the plans of what follows don't hold every algorithm's again
    return labels_from_columns(shared_table(out, "vanilla"), "id", list(algos))


def jaccard_neighbours(labels: LabelTable, theta: float) -> DataFrame:
    """u, v, agree of the atoms with Jaccard similarity of their (source, value) items at least theta; missing is a value.

    Tuples of m items that agree on s have similarity s / (2m - s), so the test is on s alone.
    """
    atoms = numbered(labels).withColumnRenamed("atom_id", "u")
    m = len(labels.sources)
    least = min(s for s in range(m + 1) if s >= theta * (2 * m - s))
    if not least:
        raise ValueError("theta must be above 0: else all pairs are neighbours")
    # agreement in s of m sources is a distance of 1 - s / m
    plain = replace(labels, weights=(1,) * m, missing="as_value")
    near = near_pairs(atoms, plain, 1 - Fraction(least, m), strict=False)
    return near.select("u", "v", (m - F.col("num") / 2).cast("long").alias("agree"))


def common_neighbour_links(neighbours: DataFrame) -> DataFrame:
    """u, v, links: the number of common neighbours of two atoms, each its own neighbour as well."""
    both = neighbours.select("u", "v").unionByName(neighbours.select(F.col("v").alias("u"), F.col("u").alias("v")))
    both = both.unionByName(both.select("u", F.col("u").alias("v")).distinct())
    return both.alias("a").join(both.alias("b"), (F.col("a.v") == F.col("b.v")) & (F.col("a.u") < F.col("b.u"))).groupBy(F.col("a.u").alias("u"), F.col("b.u").alias("v")).agg(F.count("*").alias("links"))


def link_count_kernel(codes: np.ndarray, cnt: np.ndarray, k: int, theta: float) -> np.ndarray:
    """Merges the clusters with the most common-neighbour links, normalised by the links that their sizes would let expect."""
    a, m = codes.shape
    agree = sum((codes[:, i][:, None] == codes[:, i][None, :]).astype(np.int64) for i in range(m))
    near = (agree >= theta * (2 * m - agree)).astype(np.float64)
    links = (near * cnt[None, :]) @ near.T * cnt[:, None] * cnt[None, :]
    np.fill_diagonal(links, 0)
    size, owner, alive = cnt.astype(float).copy(), np.arange(a), np.ones(a, bool)
    power = 1 + 2 * (1 - theta) / (1 + theta)
    clusters = a

    def row(i: int) -> np.ndarray:
        expected = (size[i] + size) ** power - size[i] ** power - size**power
        out = np.where(alive & (links[i] > 0), links[i] / expected, -1.0)
        out[i] = -1
        return out

    best = np.zeros(a, int)
    high = np.full(a, -1.0)
    for i in range(a):
        r = row(i)
        best[i], high[i] = r.argmax(), r.max(initial=-1)
    while clusters > k:
        i = int(np.where(alive, high, -1).argmax())
        if high[i] <= 0:
            break
        j = int(best[i])
        i, j = min(i, j), max(i, j)
        links[i] += links[j]
        links[:, i] = links[i]
        links[i, i] = 0
        size[i] += size[j]
        alive[j], clusters = False, clusters - 1
        owner[owner == j] = i
        high[j] = -1
        for r in np.flatnonzero(alive & ((best == i) | (best == j) | (links[i] > 0))):
            x = row(r)
            best[r], high[r] = x.argmax(), x.max()
        x = row(i)
        best[i], high[i] = x.argmax(), x.max()
    return owner


def link_count_of_many(codes: np.ndarray, cnt: np.ndarray, k: int, theta: float) -> np.ndarray:
    """``link_count_kernel`` with the pairs that have links alone, in rows of sorted places."""
    a, m = codes.shape
    near = []
    for i in range(a):
        agree = (codes == codes[i]).sum(axis=1)
        near.append(np.flatnonzero(agree >= theta * (2 * m - agree)))
    weight, links = cnt.astype(np.float64), []
    for i in range(a):
        others = np.concatenate([near[v] for v in near[i]])
        common = np.bincount(others, weights=np.repeat(weight[near[i]], [len(near[v]) for v in near[i]]), minlength=a)
        common[i] = 0
        at = np.flatnonzero(common)
        links.append((at, common[at] * weight[i] * weight[at]))
    size, owner, alive = weight.copy(), np.arange(a), np.ones(a, bool)
    power = 1 + 2 * (1 - theta) / (1 + theta)
    best, high, clusters = np.zeros(a, int), np.full(a, -1.0), a

    def look(i: int) -> None:
        at, n = links[i]
        best[i], high[i] = 0, -1
        if len(at):
            rate = n / ((size[i] + size[at]) ** power - size[i] ** power - size[at] ** power)
            best[i], high[i] = at[rate.argmax()], rate.max()

    for i in range(a):
        look(i)
    while clusters > k:
        i = int(high.argmax())
        if high[i] <= 0:
            break
        i, j = sorted((i, int(best[i])))
        both = np.concatenate([links[i][0], links[j][0]])
        at, where = np.unique(both, return_inverse=True)
        n = np.bincount(where, weights=np.concatenate([links[i][1], links[j][1]]))
        keep = (at != i) & (at != j)
        links[i], links[j] = (at[keep], n[keep]), (at[:0], n[:0])
        for r, v in zip(*links[i], strict=True):
            others, own = links[r]
            stay = (others != i) & (others != j)
            place = int(np.searchsorted(others[stay], i))
            links[r] = (np.insert(others[stay], place, i), np.insert(own[stay], place, v))
        size[i] += size[j]
        alive[j], clusters, high[j] = False, clusters - 1, -1
        owner[owner == j] = i
        for r in (i, *links[i][0]):
            look(int(r))
    return owner


def link_count_clusters(labels: LabelTable, k: int, theta: float, sample: int | None = None, seed: int = 1, cap: int = DENSE_CAP) -> DataFrame:
    """Link-based rival (C6): (labels, cnt, cluster, split); it keeps more than k clusters where no links are left.

    sample: cluster so many rows only; every other tuple goes to the cluster that holds the most neighbours of it for its size, or, without any, stays alone.
    """
    solve = lambda t: _codes_kernel(t, lambda codes, cnt: (link_count_kernel if len(cnt) <= cap else link_count_of_many)(codes, cnt, k, theta))
    if sample is None:
        return solve(labels).drop("atom_id")
    power = (1 - theta) / (1 + theta)
    m = len(labels.sources)

    def score(codes: list[np.ndarray], sizes: np.ndarray, agree_of) -> np.ndarray:
        near = agree_of >= theta * (2 * m - agree_of)
        return near.astype(np.float64)

    return _place_others(labels, solve, sample, seed, score, lambda sums, sizes: -sums / (sizes + 1.0)[None, :] ** power, alone_at=0.0)


def info_loss_kernel(codes: np.ndarray, cnt: np.ndarray, k: int, phi: float, table: int = LOSS_TABLE) -> np.ndarray:
    """Information-theoretic merges: summaries by a leader pass under phi * I / n, then least loss of mutual information down to k.

    The losses of all pairs are kept for at most ``table`` summaries; beyond them they are worked out again where a nearest one is lost, with equal results.
    """
    a, m = codes.shape
    n = cnt.sum()
    offsets = np.cumsum([0, *(int(codes[:, i].max(initial=-2)) + 2 for i in range(m))])
    items = codes + 1 + offsets[:-1][None, :]
    p = np.zeros((a, offsets[-1]))
    p[np.arange(a)[:, None], items] = 1 / m
    mass = cnt / n

    def entropy(q: np.ndarray) -> np.ndarray:
        return -np.where(q > 0, q * np.log2(np.where(q > 0, q, 1)), 0).sum(axis=-1)

    def loss(i: int, others: np.ndarray) -> np.ndarray:
        w = mass[i] + mass[others]
        mean = (mass[i] * p[i] + mass[others, None] * p[others]) / w[:, None]
        return w * entropy(mean) - (mass[i] * h[i] + mass[others] * h[others])  # the same from both sides

    h = entropy(p)
    owner = np.arange(a)
    whole = (mass[:, None] * p).sum(axis=0)
    limit = phi * (entropy(whole) - (mass * h).sum()) / n
    alive = np.ones(a, bool)
    if phi > 0:
        leaders: list[int] = []
        for i in range(a):
            if leaders:
                d = loss(i, np.array(leaders))
                j = leaders[int(d.argmin())]
                if d.min() <= limit:
                    p[j] = (mass[i] * p[i] + mass[j] * p[j]) / (mass[i] + mass[j])
                    mass[j] += mass[i]
                    h[j] = entropy(p[j])
                    owner[i], alive[i] = j, False
                    continue
            leaders.append(i)
    live = np.flatnonzero(alive)
    all_pairs = len(live) <= table
    d = np.full((a, a), np.inf) if all_pairs else None
    best, low = np.zeros(a, int), np.full(a, np.inf)

    def look(i: int) -> None:
        """The nearest of the later ones."""
        if all_pairs:
            best[i], low[i] = d[i].argmin(), d[i].min()
            return
        after = np.flatnonzero(alive[i + 1 :]) + i + 1
        low[i] = np.inf
        if len(after):
            now = loss(i, after)
            best[i], low[i] = after[now.argmin()], now.min()

    for x, i in enumerate(live):
        if all_pairs:
            d[i, live[x + 1 :]] = loss(i, live[x + 1 :])
        look(i)
    left = len(live)
    while left > k:
        i = int(low.argmin())
        j = int(best[i])
        p[i] = (mass[i] * p[i] + mass[j] * p[j]) / (mass[i] + mass[j])
        mass[i] += mass[j]
        h[i] = entropy(p[i])
        alive[j], left = False, left - 1
        owner[owner == j] = i
        low[j] = np.inf
        others = np.flatnonzero(alive & (np.arange(a) != i))
        now = loss(i, others)
        if all_pairs:
            d[j, :] = d[:, j] = np.inf
            d[i, others[others > i]] = now[others > i]
            d[others[others < i], i] = now[others < i]
        for r in [i, *np.flatnonzero(alive & ((best == i) | (best == j)))]:
            look(r)
        before = others < i
        nearer = before & (now < low[others])
        best[others[nearer]], low[others[nearer]] = i, now[nearer]
    # every tuple goes to the nearest representative
    reps = np.flatnonzero(alive)
    own = np.zeros((a, offsets[-1]))
    own[np.arange(a)[:, None], items] = 1 / m
    w0 = cnt / n
    cost = np.stack([(w0 + mass[r]) * entropy((w0[:, None] * own + mass[r] * p[r][None, :]) / (w0 + mass[r])[:, None]) - mass[r] * h[r] for r in reps], axis=1)
    return reps[cost.argmin(axis=1)]


def info_loss_clusters(labels: LabelTable, k: int, phi: float, sample: int | None = None, seed: int = 1, cap: int = DENSE_CAP) -> DataFrame:
    """Information-theoretic rival (C7): (labels, cnt, cluster, split); missing labels are values.

    sample: merge so many rows only; every other tuple goes to the cluster that agrees with it most on average, which is the nearest representative
    for tuples of one object beside large clusters.
    """
    solve = lambda t: _codes_kernel(t, lambda codes, cnt: info_loss_kernel(codes, cnt, k, phi, cap if cap < DENSE_CAP else LOSS_TABLE))
    if sample is None:
        return solve(labels).drop("atom_id")
    return _place_others(labels, solve, sample, seed, lambda codes, sizes, agree_of: agree_of.astype(np.float64), lambda sums, sizes: -sums / np.maximum(sizes, 1.0)[None, :], alone_at=None)


def _place_others(labels: LabelTable, solve, sample: int, seed: int, score, cost, alone_at: float | None) -> DataFrame:
    """Clusters a uniform sample of rows and places every tuple by the tuples of the sample; a cost of alone_at or more leaves it alone."""
    sources = list(labels.sources)
    part = labels.df.select(*sources).sample(min(1.0, 1.2 * sample / max(1, labels.df.count())), seed).limit(sample)
    solved = solve(LabelTable(part, None, labels.sources, labels.weights, labels.scale, "as_value"))
    got = solved.select(*(F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")).alias(s) for s in sources), "cnt", "cluster").toPandas()  # at most the sample's rows
    names, at = np.unique(got["cluster"].to_numpy(), return_inverse=True)
    cnt = got["cnt"].to_numpy().astype(np.float64)
    sizes = np.bincount(at, weights=cnt, minlength=len(names))
    member = np.zeros((len(got), len(names)))
    member[np.arange(len(got)), at] = cnt
    known = [got[s].to_numpy() for s in sources]
    atoms = collapse(labels)
    texts = atoms.select(*sources, "cnt", *(F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")).alias("__" + s) for s in sources), F.xxhash64(F.lit("alone"), *sources).alias("__own"))

    def run(batches):
        for b in batches:
            t = pa.Table.from_batches([b])
            out = []
            for lo in range(0, b.num_rows, 256):
                columns = [np.array(t.column("__" + s).slice(lo, 256).to_pylist(), dtype=object) for s in sources]
                agree = sum((c[:, None] == k[None, :]).astype(np.int64) for c, k in zip(columns, known, strict=True))
                price = cost(score(columns, sizes, agree) @ member, sizes)
                best = price.argmin(axis=1)
                own = np.array(t.column("__own").slice(lo, 256).to_pylist(), np.int64)
                out.append(names[best] if alone_at is None else np.where(price.min(axis=1) < alone_at, names[best], own))
            whole = t.select([*sources, "cnt"]).append_column("cluster", pa.array(np.concatenate(out).astype(np.int64)))
            yield whole.append_column("split", pa.array(np.zeros(b.num_rows, bool))).combine_chunks().to_batches()[0]

    fields = [*(f for f in atoms.schema.fields), StructField("cluster", LongType()), StructField("split", BooleanType())]
    return texts.mapInArrow(run, StructType(fields))


def kmeans_select_k(points: DataFrame, ks: list[int], features: list[str], seed: int = 1) -> DataFrame:
    """k and silhouette of k-means for each k, the best first (C13): the other way to choose the number of clusters."""
    from pyspark.ml.clustering import KMeans
    from pyspark.ml.evaluation import ClusteringEvaluator
    from pyspark.ml.feature import VectorAssembler

    v = VectorAssembler(inputCols=features, outputCol="features").transform(points).cache()
    rows = [(k, float(ClusteringEvaluator().evaluate(KMeans(k=k, seed=seed).fit(v).transform(v)))) for k in ks]
    v.unpersist()
    return points.sparkSession.createDataFrame(sorted(rows, key=lambda r: -r[1]), "k int, silhouette double")


def _codes_kernel(labels: LabelTable, kernel) -> DataFrame:
    """Atoms with the clusters of a kernel, in one task; beyond the cap the kernels keep no table of all pairs, and their time grows with the square of the atoms or faster."""
    sources = list(labels.sources)
    atoms = numbered(labels).orderBy("atom_id")

    def run(batches):
        t = pa.Table.from_batches(list(batches))
        if not t.num_rows:
            return
        t = t.take(pa.array(np.argsort(np.asarray(t.column("atom_id").combine_chunks()))))
        out = kernel(codes_of([t.column(s) for s in sources]), np.asarray(t.column("cnt").combine_chunks()))
        least = np.full(len(out), len(out))
        np.minimum.at(least, out, np.arange(len(out)))
        yield from t.append_column("cluster", pa.array(least[out].astype(np.int64))).append_column("split", pa.array(np.zeros(len(out), bool))).combine_chunks().to_batches()

    return atoms.coalesce(1).mapInArrow(run, ", ".join(f"`{f.name}` {f.dataType.simpleString()}" for f in atoms.schema) + ", cluster long, split boolean")


def supervised_reference(df: DataFrame, features: list[str], label: str, seed: int = 1) -> dict[str, float]:
    """Test error in percent of a decision tree and of naive Bayes on indexed columns (C11)."""
    from pyspark.ml import Pipeline
    from pyspark.ml.classification import DecisionTreeClassifier, NaiveBayes
    from pyspark.ml.evaluation import MulticlassClassificationEvaluator
    from pyspark.ml.feature import StringIndexer, VectorAssembler

    text = df.select(*(F.coalesce(F.col(c).cast("string"), F.lit("missing")).alias(c) for c in [*features, label]))
    prepared = Pipeline(stages=[StringIndexer(inputCols=[*features, label], outputCols=[c + "_ix" for c in [*features, label]], handleInvalid="keep"), VectorAssembler(inputCols=[c + "_ix" for c in features], outputCol="v")])
    data = prepared.fit(text).transform(text)
    train, test = data.randomSplit([0.7, 0.3], seed)
    ev = MulticlassClassificationEvaluator(labelCol=label + "_ix", metricName="accuracy")
    out = {}
    for name, c in (("decision_tree", DecisionTreeClassifier(labelCol=label + "_ix", featuresCol="v", maxBins=256)), ("naive_bayes", NaiveBayes(labelCol=label + "_ix", featuresCol="v", modelType="gaussian"))):
        out[name] = 100 * (1 - ev.evaluate(c.fit(train).transform(test)))
    return out


__all__ = ["LINKAGES", "common_neighbour_links", "info_loss_clusters", "jaccard_neighbours", "kmeans_sweep", "link_count_clusters", "linkage", "supervised_reference", "vanilla_inputs"]
