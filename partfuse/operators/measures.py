"""Costs, bounds and evaluation measures.  Costs of labels come from contingency counts, never from object pairs (R2)."""

from __future__ import annotations

from fractions import Fraction
from math import ceil, log

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import pair_numerator, pairs_of, square
from ..model import LabelTable
from .atoms import collapse, numbered


def contingency(df: DataFrame, a: str, b: str, n: str | None = None) -> DataFrame:
    """Counts of (a, b), of a and of b in one pass; level tells which (0 both, 1 only a, 2 only b, 3 all)."""
    weight = F.sum(n) if n else F.count("*")
    return df.groupingSets([[F.col(a), F.col(b)], [F.col(a)], [F.col(b)], []], a, b).agg(weight.alias("n"), F.grouping_id().alias("level"))


def disagreements(df: DataFrame, a: str, b: str, n: str | None = None) -> DataFrame:
    """Unordered pairs on which two clusterings disagree (M2), over the rows where both labels are known."""
    known = df.filter(F.col(a).isNotNull() & F.col(b).isNotNull())
    sign = F.when(F.col("level") == 0, -2).when(F.col("level").isin(1, 2), 1).otherwise(0)
    return contingency(known, a, b, n).agg(F.coalesce((F.sum(square(F.col("n")) * sign) / 2).cast("decimal(38,0)"), F.expr("cast(0 as decimal(38,0))")).alias("disagreements"))


def twice_cost(labels: LabelTable, assigned: DataFrame, cluster: str = "cluster", n: str | None = None, split: str | None = None) -> DataFrame:
    """One row: n, k, d2.  d2 = 2 * D = den * E_D, an integer; a missing slot costs half in every pair (M6 to M8).

    assigned has the label columns, the cluster, and optionally a count column and a mark of rows whose copies are all singletons.
    """
    w = F.col(n) if n else F.lit(1)
    base = assigned.select(*labels.sources, F.col(cluster).alias("__k"), w.cast("long").alias("__n"), (F.col(split) if split else F.lit(False)).alias("__s"))
    entries = F.array(*(F.struct(F.lit(s).alias("src"), F.lit(wt).alias("w"), (F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")) if labels.missing == "as_value" else F.col(s).cast("string")).alias("label")) for s, wt in zip(labels.sources, labels.weights, strict=True)))
    long = base.select("__k", "__n", "__s", F.inline(entries)).withColumn("known", F.col("label").isNotNull())
    keys, lead = ["src", "w", "known", "label", "__k", "__s"], ["src", "w", "known"]
    sets = [keys, [*lead, "label"], [*lead, "__k", "__s"], lead]
    # one pass gives the counts of label and cluster, of each alone, and of all; the bits of level name what is left out
    cells = long.groupingSets([[F.col(c) for c in g] for g in sets], *keys).agg(F.sum("__n").alias("n"), F.grouping_id().alias("level"))
    # copies of a split row are clusters of one: their own number stands for the sum of squares
    part = F.when(F.col("__s"), F.col("n").cast("decimal(38,0)")).otherwise(square(F.col("n")))
    at = lambda level, value: F.coalesce(F.sum(F.when((F.col("level") == level) & F.col("known"), value)), F.lit(0))
    per = cells.groupBy("src", "w").agg(
        (at(3, square(F.col("n"))) + at(4, part) - 2 * at(0, part)).cast("decimal(38,0)").alias("apart"),
        at(7, F.col("n")).alias("present"),
        F.sum(F.when(F.col("level") == 7, F.col("n"))).alias("total"),
    )
    cost = per.agg(F.sum(F.col("w") * (F.col("apart") + pairs_of(F.col("total")) - pairs_of(F.col("present")))).alias("v"))
    k = base.agg(F.count_distinct(F.when(~F.col("__s"), F.col("__k"))).alias("k0"), F.coalesce(F.sum(F.when(F.col("__s"), F.col("__n"))), F.lit(0)).alias("k1"), F.coalesce(F.sum("__n"), F.lit(0)).alias("n"))
    return k.crossJoin(cost).select("n", (F.col("k0") + F.col("k1")).cast("long").alias("k"), F.coalesce(F.col("v"), F.lit(0)).cast("decimal(38,0)").alias("d2"))


def aggregate_cost(labels: LabelTable, assigned: DataFrame, **kwargs) -> DataFrame:
    """D of Problem 1: total weighted disagreements with all inputs."""
    return twice_cost(labels, assigned, **kwargs).select("n", "k", (F.col("d2") / 2 / labels.scale).alias("d_total"))


def fusion_cost(labels: LabelTable, assigned: DataFrame, **kwargs) -> DataFrame:
    """E_D of Problem 2: D over the total weight."""
    return twice_cost(labels, assigned, **kwargs).select("n", "k", "d2", (F.col("d2").cast("double") / labels.den).alias("e_d"))


def fusion_cost_of_pairs(pairs: DataFrame, assigned: DataFrame) -> DataFrame:
    """E_D numerators from a sparse pair table (u, v, num, den) with u < v and an assignment (id, cluster).

    A pair that the table lacks has X = 1, and so costs 1 where it is kept together and nothing where it is cut.
    """
    a = assigned.select("id", "cluster")
    both = pairs.join(a.toDF("u", "cu"), "u").join(a.toDF("v", "cv"), "v")
    kept = F.col("cu") == F.col("cv")
    listed = both.agg(F.sum(F.when(kept, F.col("num")).otherwise(F.col("den") - F.col("num")).cast("decimal(38,0)")).alias("v"), F.count_if(kept).alias("n"), F.max("den").alias("den"))
    inside = a.groupBy("cluster").count().agg(F.sum(pairs_of(F.col("count"))).alias("kept"))
    return listed.crossJoin(inside).select((F.coalesce("v", F.lit(0)) + (F.col("kept") - F.coalesce("n", F.lit(0))) * F.coalesce("den", F.lit(1))).cast("decimal(38,0)").alias("d_num"))


def disagreement_matrix(labels: LabelTable) -> DataFrame:
    """src_a, src_b, disagreements for every pair of inputs (M3), from one table of atoms and one long aggregate of label pairs."""
    atoms = collapse(labels)
    pairs = [(a, b) for i, a in enumerate(labels.sources) for b in labels.sources[i + 1 :]]
    if not pairs:
        return labels.df.sparkSession.createDataFrame([], "src_a string, src_b string, disagreements decimal(38,0)")
    entry = lambda a, b: F.struct(F.lit(a).alias("src_a"), F.lit(b).alias("src_b"), F.col(a).cast("string").alias("x"), F.col(b).cast("string").alias("y"))
    cells = atoms.select("cnt", F.inline(F.array(*(entry(a, b) for a, b in pairs)))).filter("x is not null and y is not null").groupBy("src_a", "src_b", "x", "y").agg(F.sum("cnt").alias("n"))
    keys = ["src_a", "src_b"]
    both = cells.groupBy(*keys).agg(F.sum(square(F.col("n"))).alias("xy"))
    one = lambda c: cells.groupBy(*keys, c).agg(F.sum("n").alias("n")).groupBy(*keys).agg(F.sum(square(F.col("n"))).alias(c + c))
    return both.join(one("x"), keys).join(one("y"), keys).select(*keys, ((F.col("xx") + F.col("yy") - 2 * F.col("xy")) / 2).cast("decimal(38,0)").alias("disagreements"))


def winning_coalitions(weights: tuple[int, ...], need: Fraction, strict: bool, most: int = 64) -> list[tuple[int, ...]]:
    """Sets of sources of which every pair of objects that agrees in a weight of ``need`` (above it, if strict) agrees in one entirely.

    All least sets of that weight, if there are at most ``most``; else the lightest sources are left out, and the rest must make up for them.
    """
    order = sorted(range(len(weights)), key=lambda i: (-weights[i], i))
    while True:
        left = need - sum(w for i, w in enumerate(weights) if i not in order)
        enough = (lambda x: x > left) if strict else (lambda x: x >= left)  # noqa: B023
        out: list[tuple[int, ...]] = []

        def grow(chosen: tuple[int, ...], weight: int, at: int) -> None:
            if len(out) > most:
                return
            if enough(weight):  # noqa: B023  sources come by falling weight, so the last one is needed
                out.append(chosen)
            elif at < len(order):
                for j in range(at, len(order)):
                    grow((*chosen, order[j]), weight + weights[order[j]], j + 1)

        grow((), 0, 0)
        if len(out) <= most or len(order) == 1:
            return out
        order.pop()


def near_pairs(base: DataFrame, labels: LabelTable, limit: Fraction, strict: bool = True) -> DataFrame:
    """u, v, num, den, wu, wv of the pairs u < v of base (u, labels, cnt) with X below the limit, or at most that if not strict.

    Blocking (R5): of a pair with X < limit the agreeing sources weigh more than 1 - limit of the whole, so it agrees in all sources
    of one winning coalition; candidates meet on those labels together, and are decided exactly.  Where labels are missing, a pair agrees in some source.
    Of such pairs, one that agrees in none is not looked for.
    """
    if labels.missing == "coin":
        raise ValueError("blocking needs the expected or as_value policy")
    den, m = labels.den, len(labels.sources)
    gap = F.lit(False)
    for s in labels.sources:
        gap = gap | F.col(s).isNull()
    has_gap = labels.missing != "as_value" and bool(base.filter(gap).limit(1).count())
    sets = [(i,) for i in range(m)] if has_gap else winning_coalitions(labels.weights, (1 - limit) * labels.total_weight, strict)
    if not sets or not sets[0]:
        raise ValueError("the limit lets every pair in: give a smaller one")
    text = lambda s: F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")) if labels.missing == "as_value" else F.col(s).cast("string")
    key = lambda n, own: F.when(sum((text(labels.sources[i]).isNull().cast("int") for i in own), F.lit(0)) == 0, F.xxhash64(F.lit(n), *(text(labels.sources[i]) for i in own)))
    keyed = base.select("u", F.explode(F.array(*(key(n, own) for n, own in enumerate(sets)))).alias("key")).filter("key is not null")
    met = keyed.alias("a").join(keyed.alias("b"), (F.col("a.key") == F.col("b.key")) & (F.col("a.u") < F.col("b.u"))).select(F.col("a.u").alias("lu"), F.col("b.u").alias("rv")).distinct()
    full = met.join(base.alias("l"), F.col("lu") == F.col("l.u")).join(base.alias("r"), F.col("rv") == F.col("r.u"))
    num = pair_numerator("l", "r", labels.sources, labels.weights, labels.missing)
    out = full.select(F.col("l.u").alias("u"), F.col("r.u").alias("v"), num.alias("num"), F.lit(den).cast("long").alias("den"), F.col("l.cnt").alias("wu"), F.col("r.cnt").alias("wv"))
    near = F.col("num") * limit.denominator, F.lit(limit.numerator * den)
    return out.filter(near[0] < near[1] if strict else near[0] <= near[1])


def pair_distances(labels: LabelTable, level: str = "atom", below: float | None = None, max_atoms: int = 20_000) -> DataFrame:
    """u, v, num, den, wu, wv of the pairs u < v (M4): all of a checked number of atoms, or by blocking only those nearer than ``below``."""
    if level == "atom":
        base = numbered(labels).withColumnRenamed("atom_id", "u")
    else:
        base = labels.df.select(F.col(labels.id_col).alias("u"), *labels.sources, F.lit(1).cast("long").alias("cnt"))
    if below is not None:
        return near_pairs(base, labels, Fraction(str(below)))
    if (n := base.count()) > max_atoms:
        raise ValueError(f"{n} objects are too many for all pairs; give below= for blocking, or use the label methods")
    num = pair_numerator("l", "r", labels.sources, labels.weights, labels.missing, ids=(F.col("l.u"), F.col("r.u")))
    out = (F.col("l.u").alias("u"), F.col("r.u").alias("v"), num.alias("num"), F.lit(labels.den).cast("long").alias("den"), F.col("l.cnt").alias("wu"), F.col("r.cnt").alias("wv"))
    return base.alias("l").join(base.alias("r"), F.col("l.u") < F.col("r.u")).select(*out)


def class_pairs(labels: LabelTable, below: float | None = None, max_atoms: int = 20_000) -> DataFrame:
    """kind, u, v, num: every pair distance of objects, with each label tuple's objects as one class that its least id stands for.

    'member' rows give an object u, its class v, and the numerator of any two copies of that class; 'pair' rows the distance of two classes u < v, all of a checked number
    or those nearer than ``below``.  Two objects of different classes are as far apart as their classes, so no pair of objects is left out and none is written twice.
    """
    gap = F.lit(0).cast("long")
    for s, w in zip(labels.sources, labels.weights, strict=True):
        gap = gap + F.when(F.col(s).isNull(), w if labels.missing == "expected" else 0).otherwise(0)
    if labels.missing == "coin":
        raise ValueError("classes need the expected or as_value policy: under coins copies differ")
    classes = labels.df.groupBy(*labels.sources).agg(F.min(labels.id_col).alias("u"), F.count("*").alias("cnt"))
    named = classes.select(*(F.col(s).alias("__" + s) for s in labels.sources), F.col("u").alias("__v"))
    cond = F.lit(True)
    for s in labels.sources:
        cond = cond & F.col(s).eqNullSafe(F.col("__" + s))
    members = labels.df.join(named, cond).select(F.lit("member").alias("kind"), F.col(labels.id_col).alias("u"), F.col("__v").alias("v"), gap.alias("num"))
    table = LabelTable(classes, "u", labels.sources, labels.weights, labels.scale, labels.missing)
    pairs = near_pairs(classes, table, Fraction(str(below))) if below is not None else pair_distances(table, "object", max_atoms=max_atoms)
    return members.unionByName(pairs.select(F.lit("pair").alias("kind"), "u", "v", F.col("num").cast("long").alias("num")))


def label_frequencies(labels: LabelTable) -> DataFrame:
    return labels.long().groupBy("src", "label").agg(F.count("*").alias("n"))


def incident_weight(labels: LabelTable) -> DataFrame:
    """atoms with weight: the sum of numerators from one of its objects to all others (M12), from label counts alone."""
    atoms = collapse(labels)
    total = labels.df.agg(F.count("*").alias("__total"))
    out = atoms.crossJoin(F.broadcast(total))
    expr = F.lit(0).cast("decimal(38,0)")
    for i, (s, w) in enumerate(zip(labels.sources, labels.weights, strict=True)):
        f, p = f"__f{i}", f"__p{i}"
        freq = atoms.groupBy(s).agg(F.sum("cnt").alias(f)).withColumnRenamed(s, f"__l{i}")
        present = atoms.filter(F.col(s).isNotNull()).agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias(p))
        out = out.join(freq, F.col(s).eqNullSafe(F.col(f"__l{i}"))).crossJoin(F.broadcast(present))
        apart = 2 * (F.col(p) - F.col(f)) + (F.col("__total") - F.col(p))
        value = 2 * (F.col("__total") - F.col(f)) if labels.missing == "as_value" else F.when(F.col(s).isNull(), F.col("__total") - 1).otherwise(apart)
        expr = expr + w * value.cast("decimal(20,0)")
    return out.select(*labels.sources, "cnt", expr.cast("decimal(38,0)").alias("weight"))


def majority_bound(labels: LabelTable, max_atoms: int = 20_000) -> DataFrame:
    """bound_d2: what an ideal solver that follows every pair's majority would pay, times den (M9); exact on atoms."""
    den = labels.den
    cross = pair_distances(labels, max_atoms=max_atoms).agg(F.sum((F.col("wu") * F.col("wv")).cast("decimal(38,0)") * F.least("num", den - F.col("num"))).alias("v"))
    own = F.lit(0).cast("long")
    if labels.missing != "as_value":
        for s, w in zip(labels.sources, labels.weights, strict=True):
            own = own + F.when(F.col(s).isNull(), w).otherwise(0)
    inside = collapse(labels).agg(F.sum(pairs_of(F.col("cnt")) * F.least(own, F.lit(den) - own)).alias("w"))
    return cross.crossJoin(inside).select((F.coalesce("v", F.lit(0)) + F.coalesce("w", F.lit(0))).cast("decimal(38,0)").alias("bound_d2"))


def majority_bound_sampled(labels: LabelTable, pairs: int = 100_000, delta: float = 0.01, seed: int = 1) -> DataFrame:
    """Unbiased estimate of the bound from hashed random pairs, with a Hoeffding half-width at confidence 1 - delta."""
    n = labels.df.count()
    pick = lambda t: labels.df.orderBy(F.xxhash64(F.col(labels.id_col), F.lit(f"{seed}{t}"))).limit(min(n, pairs))
    from pyspark.sql import Window

    row = lambda df, t: df.withColumn("__r", F.row_number().over(Window.orderBy(F.xxhash64(F.col(labels.id_col), F.lit(f"{seed}{t}")))))
    l, r = row(pick("a"), "a").alias("l"), row(pick("b"), "b").alias("r")
    num = pair_numerator("l", "r", labels.sources, labels.weights, labels.missing, ids=(F.col(f"l.{labels.id_col}"), F.col(f"r.{labels.id_col}")))
    both = l.join(r, (F.col("l.__r") == F.col("r.__r")) & (F.col(f"l.{labels.id_col}") != F.col(f"r.{labels.id_col}"))).select(F.least(num, labels.den - num).alias("x"))
    all_pairs = n * (n - 1) / 2
    return both.agg(F.count("*").alias("s"), (F.avg("x") * all_pairs).alias("bound_d2"), (F.sqrt(F.lit(log(2 / delta)) / (2 * F.count("*"))) * 0.5 * labels.den * all_pairs).alias("half_width"))


def impurity(assigned: DataFrame, cluster: str, label: str) -> DataFrame:
    """n, minority and the impurity index in percent (M15), over the rows with a class."""
    per = assigned.filter(F.col(label).isNotNull()).groupBy(cluster, label).count().groupBy(cluster).agg(F.sum("count").alias("s"), F.max("count").alias("m"))
    return per.agg(F.sum("s").alias("n"), F.sum(F.col("s") - F.col("m")).alias("minority")).select("n", "minority", (100.0 * F.col("minority") / F.col("n")).alias("impurity"))


def confusion(assigned: DataFrame, cluster: str, label: str) -> DataFrame:
    """Long form: class, cluster, n (M16); pivot it for display."""
    return assigned.groupBy(F.col(label).alias("class"), F.col(cluster).alias("cluster")).agg(F.count("*").alias("n"))


def num_clusters(assigned: DataFrame, cluster: str = "cluster") -> DataFrame:
    return assigned.agg(F.count_distinct(cluster).alias("k"))


def pair_agreement(df: DataFrame, a: str, b: str) -> DataFrame:
    """Share of pairs on which two clusterings agree."""
    n = df.agg(F.count("*").alias("n"))
    return disagreements(df, a, b).crossJoin(n).select((1 - F.col("disagreements").cast("double") / F.nullif(pairs_of(F.col("n")).cast("double"), F.lit(0.0))).alias("agreement"))


def outliers(assigned: DataFrame, max_size: int = 1, cluster: str = "cluster") -> DataFrame:
    """Members of clusters of at most max_size."""
    small = assigned.groupBy(cluster).agg(F.count("*").alias("size")).filter(F.col("size") <= max_size)
    return assigned.join(small, cluster)


def distance_to_own(labels: LabelTable, result_atoms: DataFrame) -> DataFrame:
    """labels, cnt, cluster, size and mean distance of one object to the others of its cluster (null for clusters of one), from histograms."""
    sizes = result_atoms.filter("not split").groupBy("cluster").agg(F.sum("cnt").alias("size"))
    out = result_atoms.join(sizes, "cluster", "left").withColumn("size", F.when(F.col("split"), 1).otherwise(F.col("size")))
    apart = F.lit(0).cast("decimal(38,0)")
    for i, (s, w) in enumerate(zip(labels.sources, labels.weights, strict=True)):
        text = F.coalesce(F.col(s).cast("string"), F.lit("\x00missing")) if labels.missing == "as_value" else F.col(s).cast("string")
        kept = result_atoms.filter("not split").select("cluster", text.alias("t"), "cnt").filter("t is not null")
        same = kept.groupBy("cluster", "t").agg(F.sum("cnt").alias(f"same{i}")).withColumnRenamed("t", f"t{i}")
        known = kept.groupBy("cluster").agg(F.sum("cnt").alias(f"known{i}"))
        out = out.withColumn("text", text).join(known, "cluster", "left").join(same.withColumnRenamed("cluster", f"c{i}"), (F.col("cluster") == F.col(f"c{i}")) & (F.col("text") == F.col(f"t{i}")), "left").drop("text", f"t{i}", f"c{i}")
        present = F.coalesce(F.col(f"known{i}"), F.lit(0))
        # twice the distance: 2 to known others with another label, 1 to each other object where a label is missing
        twice = F.when(text.isNull(), F.col("size") - 1).otherwise(2 * (present - F.coalesce(F.col(f"same{i}"), F.lit(0))) + F.col("size") - present)
        apart = apart + F.lit(w) * twice
    mean = F.when(F.col("size") > 1, apart.cast("double") / (F.col("size") - 1) / labels.den)
    return out.select(*labels.sources, "cnt", "cluster", "size", mean.alias("mean_distance"))


def lift(assigned: DataFrame, columns: list[str], cluster: str = "cluster", max_size: int | None = None) -> DataFrame:
    """cluster, size, column, value, n and lift of the commonest value of each column in each cluster (of at most max_size members).

    lift: the value's share in the cluster over its share in the whole table; ties go to the least value.
    """
    entry = lambda c: F.struct(F.lit(c).alias("column"), F.coalesce(F.col(c).cast("string"), F.lit("missing")).alias("value"))
    sized = assigned.select(F.col(cluster).alias("cluster"), F.inline(F.array(*(entry(c) for c in columns))))
    counts = sized.groupBy("cluster", "column", "value").agg(F.count("*").alias("n"))
    sizes = assigned.groupBy(F.col(cluster).alias("cluster")).agg(F.count("*").alias("size"))
    if max_size is not None:
        sizes = sizes.filter(F.col("size") <= max_size)
    top = counts.join(sizes, "cluster").groupBy("cluster", "size", "column").agg(F.max(F.struct("n", "value")).alias("r"), F.max("n").alias("n"))
    least = counts.join(top.select("cluster", "column", "n"), ["cluster", "column", "n"]).groupBy("cluster", "column", "n").agg(F.min("value").alias("value"))
    whole = counts.groupBy("column", "value").agg(F.sum("n").alias("all_n"))
    total = assigned.agg(F.count("*").alias("total"))
    out = top.select("cluster", "size", "column").join(least, ["cluster", "column"]).join(whole, ["column", "value"]).crossJoin(F.broadcast(total))
    return out.select("cluster", "size", "column", "value", "n", (F.col("n") / F.col("size") * F.col("total") / F.col("all_n")).alias("lift"))


def small_clusters(assigned: DataFrame, cluster: str, max_size: int = 8) -> DataFrame:
    return outliers(assigned, max_size, cluster).orderBy(F.desc("size"), cluster)


def symmetric_bound(pairs: DataFrame) -> DataFrame:
    """The least c such that every distance but 0 and 1 lies within 1 - c and c, as num over den."""
    return pairs.filter("num > 0 and num < den").agg(F.max(F.greatest("num", F.col("den") - F.col("num"))).alias("num"), F.max("den").alias("den"))


def triangle_violations(pairs: DataFrame) -> DataFrame:
    """Triples with X(u, w) > X(u, v) + X(v, w) (M23); for small tables."""
    both = pairs.select("u", "v", "num").unionByName(pairs.select(F.col("v").alias("u"), F.col("u").alias("v"), "num"))
    a, b, c = both.alias("a"), both.alias("b"), both.alias("c")
    chain = a.join(b, F.col("a.v") == F.col("b.u")).join(c, (F.col("c.u") == F.col("a.u")) & (F.col("c.v") == F.col("b.v")))
    return chain.filter(F.col("c.num") > F.col("a.num") + F.col("b.num")).select(F.col("a.u").alias("u"), F.col("a.v").alias("v"), F.col("b.v").alias("w"))


def edge_ratio_violations(pairs: DataFrame, assigned: DataFrame) -> DataFrame:
    """Edges that an assignment pays above c / (1 - c) of what the optimum could pay at least (M24): kept at X = 1 or cut at X = 0."""
    a = assigned.select("id", "cluster")
    both = pairs.join(a.toDF("u", "cu"), "u").join(a.toDF("v", "cv"), "v")
    kept = F.col("cu") == F.col("cv")
    return both.filter((kept & (F.col("num") == F.col("den"))) | (~kept & (F.col("num") == 0))).select("u", "v")


def required_sample(n: int, share: float, delta: float | None = None) -> int:
    """Rows to sample so that each cluster holding the given share of n objects is hit with probability 1 - delta (P6s)."""
    delta = delta or 1 / max(2, n)
    return min(n, ceil(log(1 / (delta * share)) / share))


def histograms(assigned: DataFrame, sources: tuple[str, ...], cluster: str = "cluster", n: str | None = None) -> DataFrame:
    """cluster, src, label, cnt without missing labels."""
    w = F.col(n) if n else F.lit(1)
    entries = F.array(*(F.struct(F.lit(s).alias("src"), F.col(s).cast("string").alias("label")) for s in sources))
    return assigned.select(F.col(cluster).alias("cluster"), w.cast("long").alias("w"), F.inline(entries)).filter("label is not null").groupBy("cluster", "src", "label").agg(F.sum("w").alias("cnt"))


def assignment_costs(labels: LabelTable, hist: DataFrame) -> DataFrame:
    """For each row of labels and cluster that shares a label with it: gain = sum of w * (present - 2 * matching).

    The gain is den * (cost in the cluster - cost as a singleton) / 2 summed over members, and negative where joining pays.  Clusters
    that share no label never pay, so they need no row.
    """
    present = hist.groupBy("cluster", "src").agg(F.sum("cnt").alias("present"))
    weights = labels.df.sparkSession.createDataFrame([(s, w) for s, w in zip(labels.sources, labels.weights, strict=True)], "src string, w long")
    rows = labels.long().join(F.broadcast(weights), "src")
    touched = rows.join(hist, ["src", "label"]).select(labels.id_col, "cluster", "src", (-2 * F.col("w") * F.col("cnt")).alias("part"))
    pairs = touched.select(labels.id_col, "cluster").distinct()
    base = pairs.join(rows, labels.id_col).join(present, ["cluster", "src"]).select(labels.id_col, "cluster", "src", (F.col("w") * F.col("present")).alias("part"))
    return touched.unionByName(base).groupBy(labels.id_col, "cluster").agg(F.sum("part").alias("gain"))


def cluster_distances(hist: DataFrame, sizes: DataFrame, labels: LabelTable) -> DataFrame:
    """a, b, num, den of the mean distance between clusters that share a label, complete labels only (M13).  num / den = mean X."""
    weights = labels.df.sparkSession.createDataFrame([(s, w) for s, w in zip(labels.sources, labels.weights, strict=True)], "src string, w long")
    x, y = hist.alias("x"), hist.alias("y")
    shared = x.join(y, (F.col("x.src") == F.col("y.src")) & (F.col("x.label") == F.col("y.label")) & (F.col("x.cluster") < F.col("y.cluster"))).join(F.broadcast(weights), F.col("x.src") == weights["src"])
    dot = shared.groupBy(F.col("x.cluster").alias("a"), F.col("y.cluster").alias("b")).agg(F.sum(F.col("x.cnt").cast("decimal(19,0)") * F.col("y.cnt").cast("decimal(19,0)") * F.col("w")).cast("decimal(38,0)").alias("dot"))
    s = sizes.select("cluster", "size")
    both = dot.join(s.toDF("a", "sa"), "a").join(s.toDF("b", "sb"), "b")
    whole = (F.col("sa").cast("decimal(19,0)") * F.col("sb") * labels.total_weight).cast("decimal(38,0)")
    return both.select("a", "b", (whole - F.col("dot")).cast("decimal(38,0)").alias("num"), whole.alias("den"))
