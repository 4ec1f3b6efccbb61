"""The fusion methods.  Each takes a LabelTable (or a pair table) and gives a FusionResult whose atoms carry the cluster.

A dense form runs on atoms in one task, behind a check of their number; beyond it come distributed rounds or a sample.
"""

from __future__ import annotations

from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark import StorageLevel
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.types import StructField, StructType

from ..model import FusionResult, LabelTable
from ..plans import DENSE_CAP, choose
from . import kernels, measures
from .atoms import collapse, hashed_atoms, numbered
from .rounds import average_merge_rounds, ball_carving_rounds, center_splitting_rounds, local_move_rounds, shared_table


def codes_of(columns: list) -> np.ndarray:
    """Integer codes by column, -1 for missing; labels count by their text."""
    out = []
    for c in columns:
        values = c.combine_chunks() if isinstance(c, pa.ChunkedArray) else c
        d = values.dictionary_encode()
        out.append(np.where(np.asarray(d.is_null()), -1, np.asarray(d.indices.fill_null(0))).astype(np.int64))
    return np.stack(out, axis=1) if out else np.zeros((0, 0), np.int64)


def solve_dense(labels: LabelTable, kernel, extra: str | None = None) -> DataFrame:
    """atoms with cluster and split, from kernel(num, own, cnt, den, first labels) in a single task over a checked number of atoms."""
    sources, weights, den, as_value = list(labels.sources), list(labels.weights), labels.den, labels.missing == "as_value"
    atoms = numbered(labels, extra_atoms(labels, extra)).orderBy("atom_id")
    keep = [*sources, "cnt", "atom_id", *([extra] if extra else [])]
    schema = StructType([*(atoms.schema[c] for c in keep), *StructType.fromDDL("cluster long, split boolean").fields])

    def run(batches):
        t = [b for b in batches if b.num_rows]
        if not t:
            return
        table = pa.Table.from_batches(t)
        ids = np.asarray(table.column("atom_id").combine_chunks())
        order = np.argsort(ids)
        table = table.take(pa.array(order))
        codes, cnt = codes_of([table.column(s) for s in sources]), np.asarray(table.column("cnt").combine_chunks()).astype(np.int64)
        num, own = kernels.numerators(codes, weights, as_value), kernels.own_numerators(codes, weights, as_value)
        first = np.asarray(table.column(extra).combine_chunks()) if extra else None
        got = kernel(num, own, cnt, den, first)
        cluster, split = got if isinstance(got, tuple) else (got, np.zeros(len(cnt), bool))
        # a cluster is named by its least atom
        least = np.full(len(cnt) + 1, len(cnt))
        np.minimum.at(least, cluster, np.arange(len(cnt)))
        out = table.append_column("cluster", pa.array(least[cluster].astype(np.int64))).append_column("split", pa.array(split))
        yield from out.select(schema.names).combine_chunks().to_batches()

    return atoms.select(*keep).coalesce(1).mapInArrow(run, schema)


def extra_atoms(labels: LabelTable, extra: str | None) -> DataFrame:
    if not extra:
        return collapse(labels)
    return labels.df.groupBy(*labels.sources).agg(F.count("*").alias("cnt"), F.min(extra).alias(extra))


def _dense(method: str, labels: LabelTable, kernel, extra: str | None = None) -> FusionResult:
    return FusionResult(method, labels, solve_dense(labels, kernel, extra).persist(StorageLevel.MEMORY_AND_DISK))


def best_input(labels: LabelTable) -> FusionResult:
    """The input with the least total disagreements with all others; ties go to the first name (P1).  Never touches pairs of objects.

    A candidate's own missing labels count as singletons.
    """
    costs = input_costs(labels).collect()  # a row per input
    best = min(costs, key=lambda r: (r["d2"], r["src"]))["src"]
    named = F.xxhash64(F.col(best).cast("string"))
    if labels.missing != "as_value":
        named = F.when(F.col(best).isNull(), F.col("atom_id")).otherwise(named)
    out = hashed_atoms(labels).withColumn("cluster", named).withColumn("split", F.col(best).isNull() if labels.missing != "as_value" else F.lit(False))
    return FusionResult("best_input", labels, out, [(best, min(r["d2"] for r in costs))])


def input_costs(labels: LabelTable) -> DataFrame:
    """src, d2 = 2 * D of every input as a partition."""
    out = None
    complete = labels.missing == "as_value" or not labels.df.filter(" or ".join(f"`{s}` is null" for s in labels.sources)).limit(1).count()
    if complete and labels.missing != "as_value":
        m = measures.disagreement_matrix(labels)
        both = m.select(F.col("src_a").alias("src"), F.col("src_b").alias("other"), "disagreements").unionByName(m.select(F.col("src_b").alias("src"), F.col("src_a").alias("other"), "disagreements"))
        weights = labels.df.sparkSession.createDataFrame(list(zip(labels.sources, labels.weights, strict=True)), "src string, w long")
        sums = both.join(F.broadcast(weights.withColumnRenamed("src", "other")), "other").groupBy("src").agg(F.sum(2 * F.col("disagreements") * F.col("w")).cast("decimal(38,0)").alias("d2"))
        return weights.join(sums, "src", "left").select("src", F.coalesce("d2", F.expr("cast(0 as decimal(38,0))")).alias("d2"))
    atoms = collapse(labels)
    for s in labels.sources:
        marked = atoms.withColumn("__split", F.col(s).isNull() if labels.missing != "as_value" else F.lit(False)).withColumn("__c", F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")))
        one = measures.twice_cost(labels, marked, "__c", "cnt", "__split").select(F.lit(s).alias("src"), "d2")
        out = one if out is None else out.unionByName(one)
    return out


def zero_distance_groups(labels: LabelTable) -> FusionResult:
    """One cluster per label tuple (P7); objects with the same missing slots are not at distance 0 and stay apart."""
    atoms = hashed_atoms(labels)
    gap = F.lit(False)
    for s in labels.sources:
        gap = gap | (F.col(s).isNull() if labels.missing != "as_value" else F.lit(False))
    return FusionResult("zero_distance_groups", labels, atoms.withColumn("cluster", F.col("atom_id")).withColumn("split", gap))


def single_cluster(labels: LabelTable) -> FusionResult:
    return FusionResult("single_cluster", labels, hashed_atoms(labels).withColumn("cluster", F.lit(0).cast("long")).withColumn("split", F.lit(False)))


def all_singletons(labels: LabelTable) -> FusionResult:
    return FusionResult("all_singletons", labels, hashed_atoms(labels).withColumn("cluster", F.col("atom_id")).withColumn("split", F.lit(True)))


def _alpha(alpha: float | str) -> float:
    value = 1 / 3 if alpha == "three-way" else float(alpha)
    if not 0 <= value <= 0.5:
        raise ValueError("alpha must lie in [0, 1/2]: beyond it every ball is accepted")
    return value


def ball_carving(labels: LabelTable, alpha: float | str = 0.25, order: str = "incident", keep_atoms: bool = False, cap: int = DENSE_CAP, seed: int = 0) -> FusionResult:
    """Balls of radius 1/2 around nodes in the order of their incident weight (P2); beyond the cap the same balls, in rounds."""
    value = _alpha(alpha)
    if choose(labels, cap).strategy != "dense":
        return ball_carving_rounds(labels, value, order, keep_atoms, seed)
    return _dense("ball_carving", labels, lambda num, own, cnt, den, _: kernels.ball_carving(num, cnt, den, value, order, keep_atoms, seed, own))


def average_merge(labels: LabelTable, stop: float = 0.5, k: int | None = None, cap: int = DENSE_CAP) -> FusionResult:
    """Bottom-up merges by mean distance (P3); beyond the cap mutual nearest clusters merge in rounds.

    Rounds look only at clusters that share a label, so a fixed k or a stop above 1/2, which may need others, is refused there.
    """
    limit = Fraction(str(stop)).limit_denominator(10**6)
    if choose(labels, cap).strategy != "dense":
        if k is not None or limit > Fraction(1, 2):
            raise ValueError("a fixed k or a stop above 1/2 needs the dense form: more atoms than its cap")
        return average_merge_rounds(labels, limit)
    return _dense("average_merge", labels, lambda num, own, cnt, den, _: kernels.average_merge(num, cnt, den, limit, k))


def center_splitting(labels: LabelTable, k: int | None = None, assign: str = "center", cap: int = DENSE_CAP, first: str = "exact") -> FusionResult:
    """Top-down splits by far centres (P4); beyond the cap one pass a centre.  first='sweep' takes the first pair from a double sweep there."""
    if choose(labels, cap).strategy != "dense":
        if assign != "center":
            raise ValueError("assign='cost' needs the dense form: more atoms than its cap")
        return center_splitting_rounds(labels, k, first)
    return _dense("center_splitting", labels, lambda num, own, cnt, den, _: kernels.center_splitting(num, own, cnt, den, k, assign))


def local_moves(labels: LabelTable, init: str | FusionResult = "singletons", k0: int = 10, max_sweeps: int = 1000, k: int | None = None, cap: int = DENSE_CAP, seed: int = 1) -> FusionResult:
    """Single moves until none helps (P5); from a start of its own or as the second step after another method.

    Beyond the cap moves are made in guarded batches, which end in a partition that no single move improves, though not always the same one.
    """
    if choose(labels, cap).strategy != "dense":
        if k is not None:
            raise ValueError("a fixed k needs the dense form: more atoms than its cap")
        return local_move_rounds(labels, init if isinstance(init, FusionResult) else _start(labels, init, k0, seed), seed=seed)
    if isinstance(init, FusionResult):
        start = init.atoms.select(*labels.sources, F.when(F.col("split"), -1 - F.col("atom_id")).otherwise(F.col("cluster")).alias("__start"))
        cond = F.lit(True)
        joined = labels.df.alias("l").join(start.alias("s"), _null_safe(cond, labels.sources)).select(*([F.col(f"l.{labels.id_col}")] if labels.id_col else []), *(F.col(f"l.{s}") for s in labels.sources), "__start")
        with_start = LabelTable(joined, labels.id_col, labels.sources, labels.weights, labels.scale, labels.missing)
        out = _dense("local_moves", with_start, lambda num, own, cnt, den, first: kernels.local_moves(num, cnt, den, first, max_sweeps, k), "__start")
        return FusionResult("local_moves", labels, out.atoms.drop("__start"))

    def kernel(num, own, cnt, den, _):
        a = len(cnt)
        start = {"singletons": np.arange(a), "one": np.zeros(a, int)}.get(init)
        if start is None:
            start = np.random.default_rng(seed).integers(0, k or k0, a)
        return kernels.local_moves(num, cnt, den, start, max_sweeps, k)

    return _dense("local_moves", labels, kernel)


def _start(labels: LabelTable, init: str, k0: int, seed: int) -> FusionResult:
    """A trivial partition to start from."""
    if init == "one":
        return single_cluster(labels)
    atoms = hashed_atoms(labels)
    cluster = F.col("atom_id") if init == "singletons" else F.pmod(F.xxhash64("atom_id", F.lit(seed)), F.lit(k0))
    return FusionResult("start", labels, atoms.withColumn("cluster", cluster).withColumn("split", F.lit(False)))


def _null_safe(cond, sources):
    for s in sources:
        cond = cond & F.col(f"l.{s}").eqNullSafe(F.col(f"s.{s}"))
    return cond


def refine(result: FusionResult, **kwargs) -> FusionResult:
    return local_moves(result.labels, init=result, **kwargs)


METHODS = {"best_input": best_input, "ball_carving": ball_carving, "average_merge": average_merge, "center_splitting": center_splitting, "local_moves": local_moves, "zero_distance_groups": zero_distance_groups}


#: Gains of rows and clusters that a task holds at once.
SLICE = 1 << 21

# --- sampling ----------------------------------------------------------------------------------------------------------


def frozen_assignment(atoms: DataFrame, labels: LabelTable, model: DataFrame) -> DataFrame:
    """atoms with cluster: the cluster of the model of least cost, or null where a singleton is no dearer (M11, frozen model).

    model: (labels, cnt, cluster) of the sample's atoms, of a checked number; it goes to the tasks as label histograms, a list of clusters for each
    label.  Rows are scored in slices, so a task holds at most SLICE gains at once.
    """
    sources, weights = list(labels.sources), np.array(labels.weights, dtype=np.int64)
    got = model.select(*(F.col(s).cast("string").alias(s) for s in sources), "cnt", "cluster").toPandas()  # at most the sample's atoms
    names = np.sort(got["cluster"].unique()).astype(np.int64) if len(got) else np.zeros(0, np.int64)
    at = np.searchsorted(names, got["cluster"].to_numpy()) if len(got) else np.zeros(0, int)
    as_value = labels.missing == "as_value"
    tables = []
    for i, s in enumerate(sources):
        text = got[s].fillna("\x00missing") if as_value else got[s]
        known = text.notna().to_numpy()
        place = {v: j for j, v in enumerate(sorted(set(text[known])))}
        row = np.array([place[v] for v in text[known]], np.int64)
        cell, inverse = np.unique(row * max(1, len(names)) + at[known], return_inverse=True)
        count = np.bincount(inverse, weights=got["cnt"].to_numpy()[known], minlength=len(cell)).astype(np.int64)
        starts = np.searchsorted(cell, np.arange(len(place) + 1) * max(1, len(names)))
        present = np.bincount(at[known], weights=got["cnt"].to_numpy()[known], minlength=len(names)).astype(np.int64)
        # the last two rows: unknown labels match nothing, missing ones are neutral
        tables.append((place, np.append(starts, starts[-1]), cell % max(1, len(names)), 2 * weights[i] * count, weights[i] * present))
    schema = StructType([*(f for f in atoms.schema.fields if f.name not in ("cluster",)), StructField("cluster", model.schema["cluster"].dataType)])
    cast = atoms.select(*(c for c in atoms.columns if c != "cluster"), *(F.col(s).cast("string").alias("__" + s) for s in sources))

    def gains(codes: list[tuple[np.ndarray, np.ndarray]], n: int) -> np.ndarray:
        """rows x clusters"""
        out = np.zeros((n, len(names)), np.int64)
        for (row, missing), (_, starts, cluster, gain, present) in zip(codes, tables, strict=True):
            out += np.where(missing[:, None], 0, present[None, :])
            size = np.where(missing, 0, starts[row + 1] - starts[row])
            which = np.repeat(starts[row], size) + np.arange(size.sum()) - np.repeat(np.cumsum(size) - size, size)
            out[np.repeat(np.arange(n), size), cluster[which]] -= gain[which]  # a label has a cluster once
        return out

    def run(batches):
        for b in batches:
            t = pa.Table.from_batches([b])
            codes = []
            for s, (place, *_) in zip(sources, tables, strict=True):
                column = t.column("__" + s).combine_chunks()
                d = (column.fill_null("\x00missing") if as_value else column).dictionary_encode()
                rows = np.array([place.get(v, len(place)) for v in d.dictionary.to_pylist()] + [len(place)])
                gone = np.asarray(d.is_null())
                codes.append((rows[np.where(gone, len(rows) - 1, np.asarray(d.indices.fill_null(0)))], gone))
            best, joins = np.zeros(b.num_rows, np.int64), np.zeros(b.num_rows, bool)
            step = max(1, SLICE // max(1, len(names)))
            for lo in range(0, b.num_rows if len(names) else 0, step):
                part = [(row[lo : lo + step], gone[lo : lo + step]) for row, gone in codes]
                gain = gains(part, len(part[0][0]))
                best[lo : lo + step] = gain.argmin(axis=1)
                joins[lo : lo + step] = gain.min(axis=1) < 0
            cluster = pa.array(names[best], mask=~joins) if len(names) else pa.nulls(b.num_rows, pa.int64())
            yield t.select([f.name for f in schema.fields[:-1]]).append_column("cluster", cluster).combine_chunks().to_batches()[0]

    return cast.mapInArrow(run, schema)


def sample_and_assign(labels: LabelTable, base: str = "center_splitting", sample_size: int | None = None, min_share: float = 0.01, delta: float | None = None, recluster: bool = True, seed: int = 1, sample=None, refined: bool = False, max_depth: int | None = None, cap: int = DENSE_CAP, **kwargs) -> FusionResult:
    """Clusters a uniform sample, places every other atom by its least cost, and clusters the leftover singletons again.

    Leftovers are sampled level by level, as rows with all their copies, until the dense form takes them; each level settles the tuples
    of its sample, so there is an end.  A caller's max_depth that leaves too many raises.
    sample: an optional condition that marks the sampled rows (for repeatable runs); else the rows with the least hash.
    """
    n = labels.df.count()
    size = min(sample_size or measures.required_sample(n, min_share, delta), cap)
    rest, parts, log = labels, [], []
    while True:
        depth = len(parts)
        done, left_atoms = _sample_level(rest, base, size, seed + depth, sample if not depth else None, refined, kwargs)
        parts.append(_named(done, "s", depth))
        left = left_atoms.count()
        log.append(("leftover_atoms", left))
        if not left:
            break
        if not recluster:
            parts.append(left_atoms.withColumn("cluster", F.xxhash64(F.lit("left"), *labels.sources)).withColumn("split", F.lit(True)))
            break
        # the rows behind the leftover tuples, so that copies weigh in the sample and in every count
        rows = rest.df.alias("l").join(left_atoms.alias("s"), _null_safe(F.lit(True), labels.sources), "left_semi").select(*labels.sources)
        rest = LabelTable(shared_table(rows, "leftovers"), None, labels.sources, labels.weights, labels.scale, labels.missing)
        if left <= cap:
            parts.append(_named(METHODS[base](rest, **kwargs).atoms, "r", depth))
            break
        if max_depth is not None and depth + 1 >= max_depth:
            raise ValueError(f"{left} tuples are left after max_depth = {max_depth} samples, more than cap = {cap}")
    atoms = parts[0]
    for p in parts[1:]:
        atoms = atoms.unionByName(p.select(*atoms.columns))
    return FusionResult("sample_and_assign", labels, atoms.withColumn("atom_id", F.xxhash64(*labels.sources)), log)


def _named(atoms: DataFrame, kind: str, depth: int) -> DataFrame:
    sources = [c for c in atoms.columns if c not in ("cnt", "cluster", "split", "atom_id")]
    return atoms.select(*sources, "cnt", F.xxhash64(F.lit(f"{kind}{depth}"), "cluster").alias("cluster"), "split")


def _sample_level(labels: LabelTable, base: str, size: int, seed: int, sample, refined: bool, kwargs: dict) -> tuple[DataFrame, DataFrame]:
    """Atoms that a sample's clusters take, with cluster and split, and the leftover (labels, cnt)."""
    if sample is not None:
        part = labels.df.filter(sample)
    elif labels.id_col:
        part = labels.df.orderBy(F.xxhash64(F.col(labels.id_col), F.lit(seed))).limit(size)
    else:
        part = labels.df.sample(min(1.0, 1.2 * size / max(1, labels.df.count())), seed).limit(size)
    part = part.persist(StorageLevel.MEMORY_AND_DISK)
    solved = METHODS[base](LabelTable(part, labels.id_col, labels.sources, labels.weights, labels.scale, labels.missing), **kwargs)
    if refined:
        solved = refine(solved)
    model = solved.atoms.select(*labels.sources, "cnt", F.when(F.col("split"), -1 - F.col("atom_id")).otherwise(F.col("cluster")).alias("cluster"))
    placed = frozen_assignment(collapse(labels), labels, model)
    # sampled tuples keep the cluster that the base method gave them
    known = model.select(*labels.sources, F.col("cluster").alias("own"))
    both = placed.alias("l").join(F.broadcast(known).alias("s"), _null_safe(F.lit(True), labels.sources), "left").select(*(F.col(f"l.{s}") for s in labels.sources), F.col("l.cnt"), F.coalesce("own", F.col("l.cluster")).alias("cluster"))
    both = shared_table(both, "level")
    return both.filter("cluster is not null").withColumn("split", F.lit(False)), both.filter("cluster is null").drop("cluster")


# --- pair tables -------------------------------------------------------------------------------------------------------


def fuse_pairs(pairs: DataFrame, method: str, objects: DataFrame | None = None, alpha: float = 0.25, k: int | None = None, stop: float = 0.5, cap: int = DENSE_CAP) -> DataFrame:
    """(id, cluster) of Problem 2 on a user's table of distances (u, v, num, den), any metric; pairs that it lacks have X = 1 (P10)."""
    ids = pairs.select(F.col("u").alias("id")).union(pairs.select("v")).distinct() if objects is None else objects.select("id").distinct()
    if (n := ids.limit(cap + 1).count()) > cap:
        raise ValueError(f"a general distance table of more than {cap} objects needs sampling ({n})")

    def run(batches):
        t = pa.Table.from_batches(list(batches))
        u, v, num, den = (np.asarray(t.column(c).combine_chunks().fill_null(0)) for c in ("u", "v", "num", "den"))
        lone = np.asarray(t.column("v").is_null())
        names = np.unique(np.concatenate([u, v[~lone]]))
        d = int(den.max(initial=1))
        dense = np.full((len(names), len(names)), d, np.int64)
        np.fill_diagonal(dense, 0)
        a, b = np.searchsorted(names, u[~lone]), np.searchsorted(names, v[~lone])
        dense[a, b] = dense[b, a] = num[~lone]
        one, zero = np.ones(len(names), np.int64), np.zeros(len(names), np.int64)
        if method == "ball_carving":
            out, _ = kernels.ball_carving(dense, one, d, alpha)
        elif method == "average_merge":
            out = kernels.average_merge(dense, one, d, Fraction(str(stop)), k)
        elif method == "center_splitting":
            out = kernels.center_splitting(dense, zero, one, d, k)
        else:
            out = kernels.local_moves(dense, one, d, np.arange(len(names)), k=k)
        least = np.full(len(names), np.iinfo(np.int64).max)
        np.minimum.at(least, out, names)
        yield pa.RecordBatch.from_arrays([pa.array(names), pa.array(least[out])], names=["id", "cluster"])

    rows = pairs.select(F.col("u").cast("long"), F.col("v").cast("long"), F.col("num").cast("long"), F.col("den").cast("long"))
    lone = ids.select(F.col("id").cast("long").alias("u"), F.lit(None).cast("long").alias("v"), F.lit(0).cast("long").alias("num"), F.lit(1).cast("long").alias("den"))
    return rows.unionByName(lone).coalesce(1).mapInArrow(run, "id long, cluster long")


def report(result: FusionResult, bound_d2: int | None = None) -> DataFrame:
    """method, n, k, d2, e_d and the ratio to the majority bound: a row of the comparison tables."""
    cost = measures.fusion_cost(result.labels, result.atoms, n="cnt", split="split")
    ratio = F.col("d2").cast("double") / bound_d2 if bound_d2 else F.lit(None).cast("double")
    return cost.select(F.lit(result.method).alias("method"), "n", "k", "d2", "e_d", ratio.alias("ratio"))

