"""Worked example, guarantees against brute force, equivalences and edges of the fusion methods."""

import random
from collections import Counter
from fractions import Fraction

import numpy as np
import pytest
from pyspark.sql import functions as F

from partfuse import sources as S
from partfuse.model import add_hierarchy, bin_numeric, encode, federate, labels_from_columns, replicate, validate
from partfuse.operators import baselines as B
from partfuse.operators import kernels as K
from partfuse.operators import measures as M
from partfuse.operators import methods as P
from partfuse.operators.rounds import local_move_rounds
from partfuse.plans import choose


def instances(n_cases, seed=5, nulls=False):
    rng = np.random.default_rng(seed)
    for _ in range(n_cases):
        n, m = int(rng.integers(2, 7)), int(rng.integers(1, 6))
        codes = rng.integers(0, 3, (n, m))
        if nulls:
            codes[rng.random((n, m)) < 0.2] = -1
        yield n, m, codes


def setup(codes, weights=None):
    w = weights or [1] * codes.shape[1]
    one = np.ones(len(codes), np.int64)
    return K.numerators(codes, w), K.own_numerators(codes, w), one, 2 * sum(w)


def test_guarantees_against_the_optimum():
    for n, m, codes in instances(200):
        num, own, cnt, den = setup(codes)
        best, _ = K.optimal_small(num, own, cnt, den)
        pay = lambda c, s=None: K.cost(num, own, cnt, den, c, s)
        inputs = min(pay(codes[:, i]) for i in range(m))
        assert inputs * m <= 2 * (m - 1) * best or m == 1 and inputs == best == 0
        for alpha, ratio in ((0.25, 3), (0.4, 9)):
            c, s = K.ball_carving(num, cnt, den, alpha)
            assert pay(c, s) <= ratio * best
        if m == 3:
            assert pay(*K.ball_carving(num, cnt, den, 1 / 3)) <= 2 * best
        merged = K.average_merge(num, cnt, den)
        _, tuples = np.unique(codes, axis=0, return_inverse=True)
        if m > 1:
            assert pay(merged) <= (m - 1) * best and pay(tuples.ravel()) <= (m - 1) * best
        assert pay(K.center_splitting(num, own, cnt, den)) <= pay(np.zeros(n, int))
        start = K.ball_carving(num, cnt, den, 0.25)[0]
        moved = K.local_moves(num, cnt, den, start)
        assert best <= pay(moved) <= pay(start)
        bound = sum(min(int(num[u, v]), den - int(num[u, v])) for u in range(n) for v in range(u + 1, n))
        assert bound <= best


def test_average_merge_equals_plain_merging():
    for n, _, codes in instances(150, seed=9):
        num, _, cnt, den = setup(codes)
        groups = [[i] for i in range(n)]
        while len(groups) > 1:
            best = min((Fraction(int(sum(num[u, v] for u in a for v in b)), len(a) * len(b)), a[0], b[0], x, y) for x, a in enumerate(groups) for y, b in enumerate(groups) if x < y)
            if not 2 * best[0] < den:
                break
            x, y = best[3:]
            groups[x] = groups[x] + groups[y]
            del groups[y]
            groups.sort(key=min)
            for g in groups:
                g.sort()
        owner = K.average_merge(num, cnt, den)
        got = sorted(sorted(map(int, np.flatnonzero(owner == c))) for c in set(owner.tolist()))
        assert got == sorted(groups)


def test_atoms_weigh_like_their_copies():
    rng = np.random.default_rng(4)
    for _, m, codes in instances(60, seed=12):
        atoms = np.unique(codes, axis=0)
        cnt = rng.integers(1, 4, len(atoms))
        full = np.repeat(np.arange(len(atoms)), cnt)
        num, own, _, den = setup(atoms)
        fnum, fown, fone, _ = setup(atoms[full])
        for f in (lambda a, c: K.average_merge(a, c, den), lambda a, c: K.ball_carving(a, c, den, 0.4, keep_atoms=True)[0]):
            small = f(num, cnt)
            assert K.cost(num, own, cnt, den, small) == K.cost(fnum, fown, fone, den, small[full])


def test_local_moves_leave_no_improving_move():
    for n, _, codes in instances(60, seed=21):
        num, own, cnt, den = setup(codes)
        c = K.local_moves(num, cnt, den, np.random.default_rng(n).integers(0, 3, n))
        at = K.cost(num, own, cnt, den, c)
        for v in range(n):
            for to in [*set(c.tolist()), max(c) + 1]:
                other = c.copy()
                other[v] = to
                assert K.cost(num, own, cnt, den, other) >= at


def test_worked_example(spark):
    fig = S.fig_example(spark)
    assert {r["src"]: int(r["d2"]) for r in P.input_costs(fig).collect()} == {"c1": 18, "c2": 12, "c3": 10}
    third = {1: 1, 2: 2, 3: 1, 4: 2, 5: 5, 6: 5}
    for r in (P.best_input(fig), P.average_merge(fig), P.center_splitting(fig), P.ball_carving(fig, 0.4), P.ball_carving(fig, "three-way"), P.refine(P.ball_carving(fig))):
        assert dict(r.assignment().collect()) == third
    quarter = P.ball_carving(fig)
    assert P.report(quarter).first()["k"] == 6 and int(P.report(quarter).first()["d2"]) == 16
    assert int(P.report(P.single_cluster(fig)).first()["d2"]) == 74
    assert sorted(int(r["weight"]) for r in M.incident_weight(fig).collect()) == [24, 24, 24, 24, 26, 26]
    assert int(M.majority_bound(fig).first()["bound_d2"]) == 10


@pytest.mark.parametrize("missing", ["expected", "as_value"])
def test_costs_equal_pair_enumeration(spark, missing):
    rnd = random.Random(3)
    rows = [(i, *(rnd.choice([None, "a", "b", "c"]) for _ in range(3)), rnd.randrange(4)) for i in range(40)]
    df = spark.createDataFrame(rows, "id long, c0 string, c1 string, c2 string, cluster int")
    labels = labels_from_columns(df, "id", ["c0", "c1", "c2"], weights={"c1": 2.5}, missing=missing)
    w = [2, 5, 2]
    assert labels.weights == (2, 5, 2) and labels.scale == 2

    def num(u, v):
        out = 0
        for i in range(3):
            a, b = u[1 + i], v[1 + i]
            gap = missing == "expected" and (a is None or b is None)
            out += w[i] * (1 if gap else 0 if a == b else 2)
        return out

    pairs = [(num(u, v), u[4] == v[4]) for i, u in enumerate(rows) for v in rows[i + 1 :]]
    assert int(M.twice_cost(labels, df).first()["d2"]) == sum(x if kept else 18 - x for x, kept in pairs)
    assert int(M.majority_bound(labels).first()["bound_d2"]) == sum(min(x, 18 - x) for x, _ in pairs)
    sparse = M.pair_distances(labels, "object", below=0.5)
    assert sparse.count() == sum(2 * x < 18 for x, _ in pairs)
    table = M.pair_distances(labels, "object")
    assert int(M.fusion_cost_of_pairs(table, df).first()["d_num"]) == sum(x if kept else 18 - x for x, kept in pairs)
    assert M.triangle_violations(table).count() == 0


def test_weights_equal_copies_and_pair_tables_equal_labels(spark):
    t = S.customer_hier(spark, "/root/testdata/sf0.001", weights={"nation": 2})
    c = replicate(S.customer_hier(spark, "/root/testdata/sf0.001"), {"nation": 2})
    a, b = P.average_merge(t), P.average_merge(c)
    assert P.report(a).first()["d2"] == P.report(b).first()["d2"]
    fig = S.fig_example(spark)
    pairs = M.pair_distances(fig, "object").filter("num < den")
    for method in ("average_merge", "center_splitting", "local_moves"):
        assert dict(P.fuse_pairs(pairs, method).collect()) == {1: 1, 2: 2, 3: 1, 4: 2, 5: 5, 6: 5}
    assert P.fuse_pairs(pairs, "ball_carving", alpha=0.25).select("cluster").distinct().count() == 6


def test_distributed_forms_agree_with_dense(spark):
    # merges in rounds equal single merges where no two means tie: many two-valued inputs with weights of their own
    rng = np.random.default_rng(8)
    names = [f"c{i}" for i in range(24)]
    rows = [(i, *(int(x) for x in rng.integers(0, 2, 24))) for i in range(24)]
    free = labels_from_columns(spark.createDataFrame(rows, ["id", *names]), "id", names, weights={c: round(1 + float(rng.random()), 4) for c in names})
    dense, rounds = P.average_merge(free), P.average_merge(free, cap=5)
    assert dict(dense.assignment().collect()) == dict(rounds.assignment().collect())
    for order in ("incident", "id"):
        # the order by id differs where ids do, so both forms get the order of the objects
        one = P.ball_carving(free, 0.4, order=order), P.ball_carving(free, 0.4, order=order, cap=5)
        if order == "incident":
            assert dict(one[0].assignment().collect()) == dict(one[1].assignment().collect())
    dense, rounds = P.center_splitting(free), P.center_splitting(free, cap=5)
    assert dict(dense.assignment().collect()) == dict(rounds.assignment().collect())
    assert P.report(P.center_splitting(free, k=6, cap=5)).first()["k"] == 6
    t = S.lineitem_flags(spark, "/root/testdata/sf0.001")
    split = P.report(P.center_splitting(t, cap=5, first="sweep")).first()
    assert split["d2"] <= P.report(P.single_cluster(t)).first()["d2"]
    start = P.zero_distance_groups(t)
    moved = local_move_rounds(t, start)
    assert P.report(moved).first()["d2"] <= P.report(start).first()["d2"] and moved.log[-1][1] != "stopped"
    again = P.local_moves(t, moved)  # a partition that no single move improves
    assert P.report(again).first()["d2"] == P.report(moved).first()["d2"]
    for refused in (lambda: P.average_merge(t, k=3, cap=5), lambda: P.local_moves(t, k=3, cap=5), lambda: P.center_splitting(t, assign="cost", cap=5)):
        with pytest.raises(ValueError):
            refused()
    assert choose(t, 5).strategy == "distributed" and choose(t).strategy == "dense"


def test_sampling(spark):
    t = S.orders_mixed(spark, "/root/testdata/sf0.001")
    whole = P.sample_and_assign(t, "average_merge", sample=F.lit(True))
    assert P.report(whole).first()["d2"] == P.report(P.average_merge(t)).first()["d2"]
    part = P.sample_and_assign(t, "average_merge", 200)
    assert P.report(part).first()["n"] == 1500 and P.report(part).first()["d2"] < P.report(P.all_singletons(t)).first()["d2"]
    assert part.assignment().count() == 1500
    assert M.required_sample(10**12, 0.01, 1e-12) == 3224


def test_sampling_counts_every_copy_of_the_leftovers(spark):
    rnd = random.Random(8)
    tuples = [tuple(f"{c}{rnd.randrange(12)}" for c in "abc") for _ in range(150)]
    rows = [t for t in tuples for _ in range(rnd.randrange(1, 5))]
    t = labels_from_columns(spark.createDataFrame(rows, "c0 string, c1 string, c2 string"), None, ["c0", "c1", "c2"])
    r = P.sample_and_assign(t, "average_merge", 15, cap=15)
    got = {tuple(x)[:3]: x["cnt"] for x in r.atoms.select("c0", "c1", "c2", "cnt").collect()}
    assert got == Counter(rows) and r.atoms.count() == len(got)
    assert r.log[0][1] > 15 >= r.log[-1][1] and len(r.log) > 1
    assert P.report(r).first()["n"] == len(rows)
    with pytest.raises(ValueError):
        P.sample_and_assign(t, "average_merge", 15, cap=15, max_depth=1)


def test_planted_groups_are_found(spark):
    from partfuse.method_queries import fused_blobs

    for k in (3, 7):
        r = fused_blobs(spark, k).first()
        # groups that five of the nine runs keep together (all with fewer clusters than groups) count as one
        assert (r["main_clusters"] == k or k > 5 and r["main_clusters"] == k - 1) and r["agreement"] > 0.95


def test_baselines(spark):
    pts = S.planted_blobs(spark, 3, 30, noise=0.0)
    for method in B.LINKAGES:
        got = B.linkage(pts, method, 3, ["x", "y"]).join(pts, "id")
        assert M.pair_agreement(got, "label", "planted").first()["agreement"] > 0.99
    rows = [(i, *("abcd"[:1] if i < 10 else "z" for _ in range(3)), str(i % 2)) for i in range(20)]
    t = labels_from_columns(spark.createDataFrame(rows, "id long, c0 string, c1 string, c2 string, c3 string"), "id", ["c0", "c1", "c2", "c3"])
    for out in (B.link_count_clusters(t, 2, 0.5), B.info_loss_clusters(t, 2, 0.0), B.info_loss_clusters(t, 2, 0.3)):
        assert {r["c0"]: r["cluster"] for r in out.collect()}.keys() == {"a", "z"} and out.select("c0", "cluster").distinct().count() == 2


def test_linkages_beyond_the_cap_are_those_of_all_pairs(spark):
    rnd = random.Random(5)
    spots = [(rnd.gauss(c, 0.3), rnd.gauss(-c, 0.3)) for c in (0, 1, 3) for _ in range(40)]
    rows = [(i, *spots[i % 120 if i < 120 else rnd.randrange(120)]) for i in range(200)]
    few = [(i, float(i % 3), 0.0) for i in range(30)]
    for data, cap in ((rows, 60), (few, 10)):
        pts = spark.createDataFrame(data, "id long, x double, y double").repartition(3)
        for method in B.LINKAGES:
            whole, beyond = (dict(B.linkage(pts, method, 7, ["x", "y"], cap=c).collect()) for c in (4000, cap))
            pairs = {(whole[i], beyond[i]) for i in whole}
            assert len(whole) == len(beyond) and len(pairs) == len(set(whole.values())) == len(set(beyond.values())) == 7, method
    x = np.array(spots)
    for method in B.LINKAGES:  # the part without a table of pairs, to the end
        a, b = (K.linkage(x, method, 4), K.linkage_of_many(x, np.ones(len(x)), method, 4, table=5))
        assert len(set(zip(a.tolist(), b.tolist(), strict=True))) == 4


def test_rivals_beyond_the_cap_are_those_of_all_pairs(spark):
    rng = np.random.default_rng(4)
    codes = np.unique(rng.integers(-1, 3, (260, 5)), axis=0)
    cnt = rng.integers(1, 60, len(codes))
    for theta, k in ((0.4, 2), (0.6, 9), (0.8, 2)):
        assert (B.link_count_kernel(codes, cnt, k, theta) == B.link_count_of_many(codes, cnt, k, theta)).all()
    for phi in (0.0, 0.3):
        assert (B.info_loss_kernel(codes, cnt, 7, phi) == B.info_loss_kernel(codes, cnt, 7, phi, table=10)).all()
    df = spark.createDataFrame([(i, *map(int, c)) for i, c in enumerate(codes[:40])], "id long, a int, b int, c int, d int, e int")
    t = labels_from_columns(df, "id", list("abcde"))
    for rival in (lambda cap: B.link_count_clusters(t, 3, 0.4, cap=cap), lambda cap: B.info_loss_clusters(t, 3, 0.0, cap=cap)):
        assert {tuple(r) for r in rival(4000).collect()} == {tuple(r) for r in rival(10).collect()}


def test_input_builders(spark):
    df = spark.createDataFrame([(1, "x", 1.0), (2, "y", 20.0), (3, None, 300.0), (4, "x", None)], "id long, c string, v double")
    t = labels_from_columns(df, "id", ["c"])
    coded, dictionary = encode(t)
    assert dict(coded.df.select("id", "c").collect()) == {1: 1, 2: 2, 3: None, 4: 1} and dictionary.count() == 2
    for how in ("quantile", "width", "log", "kmeans"):
        out = {r["id"]: r["b"] for r in bin_numeric(df, "v", how, 2, "b").collect()}
        assert out[4] is None and out[1] <= out[2] <= out[3]
    h = add_hierarchy(t, "c", spark.createDataFrame([("x", "X"), ("y", "X")], "a string, b string"), "top")
    assert {r["id"]: r["top"] for r in h.df.collect()} == {1: "X", 2: "X", 3: None, 4: "X"}
    f = federate({"a": t, "b": labels_from_columns(df.filter("id > 1").select("id", F.col("v").alias("w")), "id", ["w"])}, "s")
    assert f.df.count() == 4 and f.df.filter("b__w is null").count() == 2
    assert tuple(validate(labels_from_columns(df.union(df), "id", ["c"])).first()) == (8, 4, 0)
    # weights of sites keep their proportions, and the policy for missing labels stays
    halves = federate({"a": labels_from_columns(df, "id", ["c"], weights={"c": 0.5}), "b": labels_from_columns(df.withColumn("d", F.lit(1)), "id", ["d"])}, "s")
    assert halves.weights == (1, 2) and halves.scale == 2 and halves.missing == "expected"
    with pytest.raises(ValueError):
        federate({"a": t, "b": labels_from_columns(df, "id", ["c"], missing="as_value")}, "s")
    with pytest.raises(ValueError):
        labels_from_columns(df, "id", ["c"], weights={"c": 0})
    with pytest.raises(ValueError):
        P.ball_carving(t, 0.7)


def test_edges(spark):
    schema = "id long, a string, b string"
    for rows in ([], [(1, "x", "y")], [(1, None, None), (2, None, None)], [(i, "x", "y") for i in range(4)], [(i, str(i), "y") for i in range(4)]):
        t = labels_from_columns(spark.createDataFrame(rows, schema), "id", ["a", "b"])
        for r in (P.average_merge(t), P.ball_carving(t), P.center_splitting(t), P.local_moves(t), P.zero_distance_groups(t), P.best_input(t), P.single_cluster(t), P.all_singletons(t)):
            assert r.assignment().count() == len(rows)
            assert P.report(r).first()["n"] == len(rows)


def test_streaming_equals_batch(spark, tmp_path):
    from partfuse import streaming as T
    from partfuse.model import LabelTable
    from partfuse.operators.atoms import collapse

    d = "/root/testdata/sf0.001"
    labels = S.events_cat(spark, d)
    model = collapse(LabelTable(labels.df.filter("id % 10 = 0"), "id", labels.sources, labels.weights)).withColumn("cluster", F.col("day").cast("long"))
    events = S.load(spark, d, "events")
    events.repartition(3).write.parquet(str(tmp_path / "in"))
    stream = T.assign_stream(T.event_labels(T.read_events(spark, str(tmp_path / "in"))), labels, model)
    got = {(r["event_id"], r["cluster"]) for r in T.run_available(stream.select("event_id", "cluster"), "assigned_events").collect()}
    batch = T.assign_stream(T.event_labels(events.withColumn("ts", F.col("ts").cast("timestamp"))), labels, model)
    assert got == {(r["event_id"], r["cluster"]) for r in batch.collect()}
    versions = spark.createDataFrame([(1, "2000-01-01"), (2, "2100-01-01")], "version int, d string").select("version", F.to_timestamp("d").alias("valid_from"))
    assert {r["version"] for r in T.as_of(events.select("event_id", "ts"), versions, F.col("ts").cast("timestamp")).collect()} == {1}


def test_ball_rounds_with_missing_labels(spark):
    rnd = random.Random(11)
    names = [f"c{i}" for i in range(12)]
    rows = [(i, *(rnd.choice([None, 0, 1, 2]) if rnd.random() < 0.4 else rnd.randrange(2) for _ in names)) for i in range(60)]
    t = labels_from_columns(spark.createDataFrame(rows, ", ".join(["id long", *(f"{c} int" for c in names)])), "id", names, weights={c: round(1 + rnd.random(), 3) for c in names})
    for alpha in (0.25, 0.4):
        assert dict(P.ball_carving(t, alpha).assignment().collect()) == dict(P.ball_carving(t, alpha, cap=5).assignment().collect())


def test_winning_coalitions():
    rng = np.random.default_rng(2)
    for _ in range(200):
        m = int(rng.integers(1, 8))
        w = tuple(int(x) for x in rng.integers(1, 9, m))
        strict, need = bool(rng.integers(0, 2)), Fraction(int(rng.integers(1, 2 * sum(w))), 2)
        for most in (1000, 4):
            sets = M.winning_coalitions(w, need, strict, most)
            assert len(sets) <= max(4, most) or m == 1
            for bits in range(1 << m):
                mine = {i for i in range(m) if bits >> i & 1}
                weight = sum(w[i] for i in mine)
                if (weight > need if strict else weight >= need):
                    assert any(mine >= set(s) for s in sets)
                elif most == 1000:
                    assert not any(mine >= set(s) for s in sets)


def test_frozen_assignment_in_slices(spark, monkeypatch):
    t = S.documents_missing(spark, "/root/testdata/sf0.001")
    model = P.average_merge(labels_from_columns(t.df.filter("id % 3 = 0"), "id", list(t.sources))).atoms
    whole = P.frozen_assignment(t.df, t, model).collect()
    monkeypatch.setattr(P, "SLICE", 20)
    assert sorted(whole) == sorted(P.frozen_assignment(t.df, t, model).collect())
    # every gain by looking at each member
    members = model.collect()
    for r in whole[:40]:
        gain = {}
        for m in members:
            own = sum(0 if r[s] is None or m[s] is None else (-1 if r[s] == m[s] else 1) for s in t.sources)
            gain[m["cluster"]] = gain.get(m["cluster"], 0) + own * m["cnt"]
        least = min(gain.items(), key=lambda x: (x[1], x[0]))
        assert r["cluster"] == (least[0] if least[1] < 0 else None)


def test_sample_misses_a_cluster_as_rarely_as_stated():
    """A cluster that holds a share f is missed by s rows with probability (1 - f)^s at most."""
    rng = np.random.default_rng(6)
    for share, size in ((0.05, 40), (0.01, 200), (0.2, 10)):
        missed = np.mean([not (rng.random(size) < share).any() for _ in range(20_000)])
        assert missed <= (1 - share) ** size + 3 * np.sqrt((1 - share) ** size / 20_000)
        assert (1 - share) ** M.required_sample(10**9, share, 0.01) <= 0.01 * share


def test_edges_kept_within_half_or_cut_beyond_are_never_worse(spark):
    """A pair with X of at most 1/2 that is kept, or of at least 1/2 that is cut, costs no more than any partition pays for it."""
    for _, _, codes in instances(40, seed=31):
        num, own, cnt, den = setup(codes)
        best, _ = K.optimal_small(num, own, cnt, den)
        assert sum(min(int(num[u, v]), den - int(num[u, v])) for u in range(len(codes)) for v in range(u)) <= best


def test_distances_to_own_cluster_and_lift(spark):
    rnd = random.Random(4)
    rows = [(i, rnd.choice([None, "a", "b"]), rnd.choice(["x", "y"]), rnd.choice([1, 2, 3])) for i in range(40)]
    t = labels_from_columns(spark.createDataFrame(rows, "id long, a string, b string, c int"), "id", ["a", "b", "c"], weights={"b": 2})
    r = P.average_merge(t)
    cluster = dict(r.assignment().collect())
    by = {x[0]: x[1:] for x in rows}
    w = dict(zip("abc", t.weights, strict=True))
    dist = lambda u, v: sum(w[k] * (0.5 if p is None or q is None else float(p != q)) for k, p, q in zip("abc", by[u], by[v], strict=True)) / sum(t.weights)
    got = {tuple(x)[:3]: x["mean_distance"] for x in M.distance_to_own(t, r.atoms).collect()}
    for i in by:
        others = [j for j in by if j != i and cluster[j] == cluster[i]]
        want = sum(dist(i, j) for j in others) / len(others) if others else None
        assert got[by[i]] == (pytest.approx(want) if others else None)
    top = M.lift(r.assignment().join(t.df, "id"), ["b"]).collect()
    for x in top:
        mine = [by[i][1] for i in by if cluster[i] == x["cluster"]]
        share = Counter(mine)
        assert x["n"] == max(share.values()) == share[x["value"]] and x["lift"] == pytest.approx(x["n"] / len(mine) * 40 / sum(v[1] == x["value"] for v in by.values()))


def test_rivals_through_a_sample(spark):
    rows = [(i, *(("p" if i % 2 else "q") if rnd > 0.1 else "z" for rnd in np.random.default_rng(i).random(6))) for i in range(300)]
    t = labels_from_columns(spark.createDataFrame(rows, ", ".join(["id long", *(f"c{j} string" for j in range(6))])), "id", [f"c{j}" for j in range(6)])
    truth = spark.createDataFrame([(i, i % 2) for i in range(300)], "id long, class int")
    for atoms in (B.link_count_clusters(t, 2, 0.4, sample=120), B.info_loss_clusters(t, 2, 0.0, sample=120)):
        r = P.FusionResult("rival", t, atoms)
        assert P.report(r).first()["n"] == 300
        assert M.impurity(r.assignment().join(truth, "id"), "cluster", "class").first()["impurity"] < 5


def test_streams_recluster_join_and_correct(spark, tmp_path):
    from partfuse import streaming as T
    from partfuse.model import LabelTable
    from partfuse.operators.atoms import collapse

    d = "/root/testdata/sf0.001"
    labels = S.events_cat(spark, d)
    model = collapse(LabelTable(labels.df.filter("id % 97 = 0"), "id", labels.sources, labels.weights)).withColumn("cluster", F.xxhash64("kind", "day", "part"))
    S.load(spark, d, "events").repartition(2).write.parquet(str(tmp_path / "in"))
    stream = lambda: T.event_labels(T.read_events(spark, str(tmp_path / "in")))
    T.recluster_leftovers(T.assign_stream(stream(), labels, model), labels, str(tmp_path / "out")).start().awaitTermination()
    batch = T.assign_stream(T.event_labels(S.load(spark, d, "events").withColumn("ts", F.col("ts").cast("timestamp"))), labels, model)
    alone = batch.filter("cluster is null").count()
    assert alone and spark.read.parquet(str(tmp_path / "out/singletons")).count() == alone
    versions = spark.read.parquet(str(tmp_path / "out/models"))
    assert versions.filter(F.col("version") == versions.agg(F.max("version")).first()[0]).agg(F.sum("cnt")).first()[0] == alone
    S.load(spark, d, "events").filter("event_id % 50 = 0").select("event_id", (F.col("ts").cast("timestamp") + F.expr("interval 5 minutes") * (F.col("event_id") % 100 / 25).cast("int")).alias("corrected_at")).write.parquet(str(tmp_path / "fix"))
    fixes = spark.readStream.schema("event_id long, corrected_at timestamp").parquet(str(tmp_path / "fix"))
    got = T.run_available(T.corrected(T.read_events(spark, str(tmp_path / "in"), 100), fixes), "corrected_events")
    assert {r["event_id"] for r in got.collect()} == {i for i in range(0, 1001, 50) if spark.read.parquet(str(tmp_path / "fix")).filter(f"event_id = {i}").count() and 5 * (i % 100 // 25) <= 10}


def test_sql_views(spark):
    from partfuse import sql

    t = S.orders_mixed(spark, "/root/testdata/sf0.001")
    r = P.zero_distance_groups(t)
    assert sql.create_views(t, r) == ["pf_labels", "pf_atoms", "pf_assigned", "pf_hist", "pf_assignment"]
    assert spark.sql("SELECT count(DISTINCT cluster) FROM pf_assignment").first()[0] == spark.table("pf_atoms").count()
    assert spark.sql("SELECT sum(cnt) FROM pf_hist WHERE src = 'status'").first()[0] == 1500


def _class_pairs_hold(spark, rows, below, policy="expected"):
    """The rows of class_pairs, expanded, are all pairs of objects (nearer than below)."""
    df = spark.createDataFrame(rows, "id long, a string, b string, c string")
    t = labels_from_columns(df, "id", ["a", "b", "c"], missing=policy)
    got = M.class_pairs(t, below).collect()
    assert len(got) < len(rows) * (len(rows) - 1) // 2
    of = {r["u"]: r["v"] for r in got if r["kind"] == "member"}
    own = {r["v"]: r["num"] for r in got if r["kind"] == "member"}
    across = {(r["u"], r["v"]): r["num"] for r in got if r["kind"] == "pair"}
    assert set(of) == {r[0] for r in rows}
    limit = 6 * below if below else 99
    for i, u in enumerate(rows):
        for v in rows[i + 1 :]:
            gap = policy == "expected"
            num = sum(1 if gap and (x is None or y is None) else 0 if x == y else 2 for x, y in zip(u[1:], v[1:], strict=True))
            x, y = sorted((of[u[0]], of[v[0]]))
            said = own[x] if x == y else across.get((x, y))
            assert said == num if num < limit else said is None or said == num


def test_class_pairs_hold_every_pair_of_objects(spark):
    rnd = random.Random(3)
    rows = [(i, rnd.choice("xy"), rnd.choice("pq"), rnd.choice("st")) for i in range(40)]
    gaps = [(i, *(rnd.choice(["x", "y", None]) for _ in range(3))) for i in range(120)]
    for below in (None, 0.5):
        _class_pairs_hold(spark, rows, below)
        _class_pairs_hold(spark, gaps, below)
        _class_pairs_hold(spark, gaps, below, "as_value")
    # many copies: as many rows as objects and pairs of classes, not pairs of objects
    many = labels_from_columns(spark.range(30_000).select("id", (F.col("id") % 3).alias("a"), (F.col("id") % 2).alias("b")), "id", ["a", "b"])
    assert M.class_pairs(many).count() == 30_000 + 15


def test_a_stream_joined_with_a_table_keeps_counts(spark):
    from partfuse import catalogue

    out = catalogue.Q["stream_static_join_events"](spark, "/root/testdata/sf0.001")
    kept = [t.name for t in spark.catalog.listTables() if t.name.startswith("partfuse_known_")]
    rows = spark.read.parquet("/root/testdata/sf0.001/events.parquet").count()
    assert sum(r["n"] for r in out.collect()) == rows and all(spark.table(t).count() < 10 for t in kept)
