"""Distributed forms: rounds over tables of atoms and label histograms, cut by tables in the shared folder.

One scalar or one row reaches the driver in a round; nothing here needs all pairs of atoms or an atom count that fits one task.
"""

from __future__ import annotations

import tempfile
import uuid
from fractions import Fraction

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..model import FusionResult, LabelTable
from . import measures
from .atoms import hashed_atoms

#: Passes that look for the farthest pair before the search is given up as hopeless.
MOST_SWEEPS = 1000
_ROOTS: dict[str, str] = {}


def shared_root(spark: SparkSession) -> str:
    """spark.checkpoint.dir; where it is unset, a local folder if all tasks run on this machine."""
    root = spark.conf.get("spark.checkpoint.dir", None)
    if root:
        return root.rstrip("/")
    master = spark.sparkContext.master
    if not master.startswith("local") or master.startswith("local-cluster"):
        raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
    app = spark.sparkContext.applicationId
    return _ROOTS.setdefault(app, "file://" + tempfile.mkdtemp(prefix="partfuse-"))


def shared_table(df: DataFrame, purpose: str, instead_of: DataFrame | None = None) -> DataFrame:
    """Writes df to the shared folder and reads it back; then removes the table that it takes the place of."""
    spark = df.sparkSession
    path = f"{shared_root(spark)}/{purpose}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    if instead_of is not None and (files := instead_of.inputFiles()):
        folder = spark._jvm.org.apache.hadoop.fs.Path(files[0].rsplit("/", 1)[0])
        folder.getFileSystem(spark._jsc.hadoopConfiguration()).delete(folder, True)
    return spark.read.schema(df.schema).parquet(path)


def _number(labels: LabelTable, values: dict) -> F.Column:
    """Numerator of the distance from a row to a tuple of labels."""
    out = F.lit(0).cast("long")
    for s, w in zip(labels.sources, labels.weights, strict=True):
        v = values[s]
        if labels.missing == "as_value":
            term = F.when(F.col(s).eqNullSafe(F.lit(v)), 0).otherwise(2)
        elif v is None:
            term = F.lit(1)
        else:
            term = F.when(F.col(s).isNull(), 1).when(F.col(s) == F.lit(v), 0).otherwise(2)
        out = out + term * w
    return out


def _farthest(labels: LabelTable, atoms: DataFrame, far, after) -> list:
    """The farthest pair, of equal ones the least: atoms in turn look for their farthest one, until a distance is as large as any can be."""
    facts = atoms.agg(*(x for s in labels.sources for x in (F.count_distinct(s), F.count_if(F.col(s).isNull())))).first()
    bound = 0
    for i, w in enumerate(labels.weights):
        kinds, gone = facts[2 * i], facts[2 * i + 1]
        if labels.missing == "as_value":
            kinds += bool(gone)
        bound += w * (2 if kinds > 1 else 1 if gone and labels.missing != "as_value" else 0)
    best, a = None, after(None)
    for _ in range(MOST_SWEEPS):
        if a is None:
            return best[1]
        d, b = far(a)
        if best is None or d > best[0]:
            best = (d, [a, b])
        if d >= bound:
            return best[1]
        a = after(a)
    raise ValueError(f"no pair at the largest possible distance within {MOST_SWEEPS} passes; use first='sweep'")


def center_splitting_rounds(labels: LabelTable, k: int | None = None, first: str = "exact") -> FusionResult:
    """Far centres without a pair table: each round is one pass over the atoms for the farthest one and one for the cost.

    first='sweep' takes the first pair from a double sweep (from the first atom to the farthest, and from there again), which is not always the farthest.
    """
    atoms = shared_table(hashed_atoms(labels), "atoms")
    cost = lambda owner: int(measures.twice_cost(labels, atoms.withColumn("cluster", owner), n="cnt").first()["d2"])
    log = [(1, cost(F.lit(0)))]
    row = F.struct("atom_id", *labels.sources)

    def far(r):
        """Distance to the farthest atom from a row, and that atom (of equal ones the least)."""
        d = _number(labels, r.asDict())
        got = atoms.filter(F.col("atom_id") != r["atom_id"]).select(F.max_by(F.struct(d.alias("d"), row.alias("r")), F.struct(d, -F.col("atom_id"))).alias("x")).first()["x"]
        return (got["d"], got["r"]) if got else (0, r)

    after = lambda r: (atoms if r is None else atoms.filter(F.col("atom_id") > r["atom_id"])).select(F.min_by(row, "atom_id").alias("r")).first()["r"]
    start = after(None)
    if start is None:
        return FusionResult("center_splitting", labels, atoms.withColumn("cluster", F.lit(0).cast("long")).withColumn("split", F.lit(False)))
    if first == "exact":
        centres = _farthest(labels, atoms, far, after)
    else:
        a = far(start)[1]
        centres = [a, far(a)[1]]
    centres = sorted(centres, key=lambda r: r["atom_id"])
    owner = F.lit(0)
    if centres[0]["atom_id"] != centres[1]["atom_id"]:
        while True:
            # a centre is its own, even where another tuple with the same missing slots is as near
            d = F.array(*(F.when(F.col("atom_id") == c["atom_id"], -1).otherwise(_number(labels, c.asDict())) for c in centres))
            own = (F.array_position(d, F.array_min(d)) - 1).cast("int")
            now = cost(own)
            log.append((len(centres), now))
            if k is None and now >= log[-2][1]:
                break
            owner = own
            if k is not None and len(centres) >= k:
                break
            nearest = F.array_min(d)
            top = atoms.select(F.max_by(F.struct(row.alias("r"), nearest.alias("d")), F.struct(nearest, -F.col("atom_id"))).alias("x")).first()["x"]
            if top["d"] <= 0:
                break
            centres.append(top["r"])
    return FusionResult("center_splitting", labels, atoms.withColumn("cluster", owner.cast("long")).withColumn("split", F.lit(False)), log)


def average_merge_rounds(labels: LabelTable, limit: Fraction = Fraction(1, 2)) -> FusionResult:
    """Mutual nearest clusters merge at once, until none is nearer than the limit.  A merge never brings a third cluster nearer than it was to the
    nearer part, so the result is that of single merges, but for ties.  Complete labels only: candidates are clusters that share a label."""
    if labels.missing != "as_value" and labels.df.filter(" or ".join(f"`{s}` is null" for s in labels.sources)).limit(1).count():
        raise ValueError("the distributed form needs complete labels; use missing='as_value' or sample_and_assign")
    atoms = shared_table(hashed_atoms(labels).withColumn("cluster", F.col("atom_id")), "merge")
    log: list[tuple] = []
    while True:
        hist = measures.histograms(atoms, labels.sources, n="cnt")
        sizes = atoms.groupBy("cluster").agg(F.sum("cnt").alias("size"))
        near = measures.cluster_distances(hist, sizes, labels).filter(limit.denominator * F.col("num") < limit.numerator * F.col("den"))
        # the mean is num / den; a double keeps the order but for near ties, which go to the least ids
        mean = (F.col("num").cast("double") / F.col("den").cast("double")).alias("x")
        both = near.select("a", "b", mean).unionByName(near.select(F.col("b").alias("a"), F.col("a").alias("b"), mean))
        best = both.groupBy("a").agg(F.min_by("b", F.struct("x", "b")).alias("b"))
        merges = shared_table(best.alias("p").join(best.alias("q"), (F.col("p.b") == F.col("q.a")) & (F.col("q.b") == F.col("p.a")) & (F.col("p.a") < F.col("p.b"))).select(F.col("p.b").alias("old"), F.col("p.a").alias("new")), "merges")
        n = merges.count()
        log.append((len(log) + 1, n))
        if not n:
            return FusionResult("average_merge", labels, atoms.withColumn("split", F.lit(False)), log)
        atoms = shared_table(atoms.join(merges, atoms["cluster"] == merges["old"], "left").select(*labels.sources, "cnt", "atom_id", F.coalesce("new", "cluster").alias("cluster")), "merge", atoms)


def ball_carving_rounds(labels: LabelTable, alpha: float, order: str = "incident", keep_atoms: bool = False, seed: int = 0) -> FusionResult:
    """Balls around many atoms at once, with the result of one after another.

    An atom acts once it comes before all free atoms within two steps of it (a step is a distance of at most 1/2): no earlier atom can then take it, or a
    member of its ball, and two that act in one round have no member in common.
    """
    share = Fraction(str(alpha)).limit_denominator(10**6)
    den = labels.den
    own = F.lit(0).cast("long")
    if labels.missing != "as_value":
        for s, w in zip(labels.sources, labels.weights, strict=True):
            own = own + F.when(F.col(s).isNull(), w).otherwise(0)
    atoms = hashed_atoms(labels)
    if order == "incident":
        weight = measures.incident_weight(labels).withColumnRenamed("cnt", "__cnt")
        cond = F.lit(True)
        for s in labels.sources:
            cond = cond & F.col(f"l.{s}").eqNullSafe(F.col(f"r.{s}"))
        atoms = atoms.alias("l").join(weight.alias("r"), cond).select(*(F.col(f"l.{s}").alias(s) for s in labels.sources), "cnt", "atom_id", F.col("weight").alias("key"))
    else:
        key = F.col("atom_id") if order == "id" else F.xxhash64("atom_id", F.lit(seed))
        atoms = atoms.withColumn("key", key.cast("decimal(38,0)"))
    atoms = shared_table(atoms.select("*", F.struct("key", "atom_id").alias("place"), own.alias("own")).drop("key"), "balls")
    pairs = measures.near_pairs(atoms.withColumnRenamed("atom_id", "u"), labels, Fraction(1, 2), strict=False).select("u", "v", "num")
    pairs = shared_table(pairs.unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v"), "num")), "balls-near")
    state = shared_table(atoms.select("atom_id", F.lit(None).cast("long").alias("cluster"), F.lit(False).alias("split")), "balls-state")
    log: list[tuple] = []
    while n := state.filter("cluster is null").count():
        free = state.filter("cluster is null").select("atom_id").join(atoms.select("atom_id", "cnt", "own", "place"), "atom_id")
        met = pairs.join(free.select(F.col("atom_id").alias("u")), "u", "left_semi").join(free.select(F.col("atom_id").alias("v"), F.col("cnt").alias("wv"), F.col("place").alias("pv")), "v")
        met = shared_table(met, "balls-met")
        first = free.select("atom_id", "place").unionByName(met.select(F.col("u").alias("atom_id"), F.col("pv").alias("place"))).groupBy("atom_id").agg(F.min("place").alias("least"))
        reach = met.join(first.withColumnRenamed("atom_id", "v"), "v").select(F.col("u").alias("atom_id"), "least").unionByName(first).groupBy("atom_id").agg(F.min("least").alias("least"))
        acting = free.join(reach, "atom_id").filter("least = place").select(F.col("atom_id").alias("u"), "cnt", "own")
        sums = met.groupBy("u").agg(F.sum(F.col("num") * F.col("wv")).alias("far"), F.sum("wv").alias("w"))
        total = (F.coalesce("far", F.lit(0)) + F.col("own") * (F.col("cnt") - 1)).cast("decimal(38,0)") * share.denominator
        room = (F.coalesce("w", F.lit(0)) + F.col("cnt") - 1).cast("decimal(38,0)") * (share.numerator * den)
        judged = shared_table(acting.join(sums, "u", "left").select("u", "cnt", (total <= room).alias("ok")), "balls-judged")
        alone = judged.select(F.col("u").alias("atom_id"), F.col("u").alias("new"), (~F.col("ok") & (F.col("cnt") > 1) & F.lit(not keep_atoms)).alias("apart"))
        taken = met.join(judged.filter("ok").select("u"), "u").select(F.col("v").alias("atom_id"), F.col("u").alias("new"), F.lit(False).alias("apart"))
        moved = state.join(alone.unionByName(taken), "atom_id", "left")
        state = shared_table(moved.select("atom_id", F.coalesce("cluster", "new").alias("cluster"), (F.col("split") | F.coalesce("apart", F.lit(False))).alias("split")), "balls-state", state)
        log.append((len(log) + 1, n))
    return FusionResult("ball_carving", labels, atoms.drop("place", "own").join(state, "atom_id"), log)


def local_move_rounds(labels: LabelTable, start: FusionResult, slices: int = 4, max_rounds: int | None = None, seed: int = 1) -> FusionResult:
    """Guarded batches: a slice of the atoms proposes moves against the current histograms; a batch counts only if the cost falls,
    else a smaller slice is tried.  It ends when all slices in turn propose nothing.  A move of one atom alone always lowers the cost, so slices of
    one atom's worth end every standstill.  A caller's max_rounds that ends it earlier is in the log as such."""
    cond = F.lit(True)
    for s in labels.sources:
        cond = cond & F.col(f"l.{s}").eqNullSafe(F.col(f"s.{s}"))
    state = shared_table(hashed_atoms(labels).alias("l").join(start.atoms.select(*labels.sources, F.xxhash64(F.col("cluster").cast("string")).alias("cluster")).alias("s"), cond).select(*(F.col(f"l.{s}") for s in labels.sources), "cnt", "l.atom_id", "cluster"), "moves")
    cost = lambda t: int(measures.twice_cost(labels, t, n="cnt").first()["d2"])
    at, log, quiet, turn, shift = cost(state), [], 0, 0, 0
    while quiet < slices:
        if max_rounds is not None and turn >= max_rounds:
            log.append((turn, "stopped", at))
            break
        part = state.filter(F.pmod(F.xxhash64("atom_id", F.lit(seed)), F.lit(slices)) == shift % slices)
        shift, turn = shift + 1, turn + 1
        table = LabelTable(part.select("atom_id", *labels.sources), "atom_id", labels.sources, labels.weights, labels.scale, labels.missing)
        gains = measures.assignment_costs(table, measures.histograms(state, labels.sources, n="cnt"))
        me = part.select("atom_id", "cnt", F.col("cluster").alias("mine"))
        # the own cluster's gain without the atom itself: its copies meet at distance 0 on known labels
        own = F.lit(0).cast("long")
        for s, w in zip(labels.sources, labels.weights, strict=True):
            own = own + F.when(F.col(s).isNotNull(), w).otherwise(0)
        self_gain = part.select(F.col("atom_id"), (F.col("cnt") * own).alias("self"))
        g = gains.join(me, "atom_id").join(self_gain, "atom_id").withColumn("gain", F.col("gain") + F.when(F.col("cluster") == F.col("mine"), F.col("self")).otherwise(0))
        best = g.groupBy("atom_id").agg(F.min_by("cluster", F.struct("gain", "cluster")).alias("to"), F.min("gain").alias("least"), F.min(F.when(F.col("cluster") == F.col("mine"), F.col("gain"))).alias("here"))
        alone = F.xxhash64(F.lit("alone"), F.col("atom_id"), F.lit(turn))
        moves = best.filter(F.least("least", F.lit(0)) < F.coalesce("here", F.lit(0))).select("atom_id", F.when(F.col("least") < 0, F.col("to")).otherwise(alone).alias("to"))
        moves = shared_table(moves, "proposals")
        n = moves.count()
        if not n:
            quiet += 1
            continue
        while True:
            new = shared_table(state.join(moves, "atom_id", "left").select(*labels.sources, "cnt", "atom_id", F.coalesce("to", "cluster").alias("cluster")), "moves")
            now = cost(new)
            if now < at or n == 1:
                break
            # together they cost more: about half of them, by hash, at last one
            some = shared_table(moves.filter(F.pmod(F.xxhash64("atom_id", F.lit(turn), F.lit(n)), F.lit(2)) == 0), "proposals")
            if not 0 < (fewer := some.count()) < n:
                some, fewer = shared_table(moves.orderBy("atom_id").limit(1), "proposals"), 1
            moves, n = some, fewer
        if now < at:
            state, at, quiet = new, now, 0
            log.append((turn, n, now))
        else:
            quiet += 1
    return FusionResult("local_moves", labels, state.withColumn("split", F.lit(False)), log)
