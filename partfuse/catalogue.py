"""The catalogue: named queries over the given tables, with independent SQL (object or atom pairs where ours uses histograms)."""

from __future__ import annotations

import uuid
from collections.abc import Callable
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import method_queries
from . import sources as S
from . import streaming as T
from .functions import pair_disagrees
from .method_queries import fused_blobs
from .model import LabelTable, add_hierarchy, bin_numeric, describe_inputs, encode, federate, labels_from_columns, replicate
from .operators import baselines as B
from .operators import measures as M
from .operators import methods as P
from .operators.atoms import collapse
from .recursive_sql import cost as cost_sql

Q: dict[str, Callable[[SparkSession, str], DataFrame]] = {}
SQL: dict[str, str] = {}

# --- the label tables in SQL -------------------------------------------------------------------------------------------

TABLES = {
    "orders": ("SELECT o_orderkey AS id, o_orderstatus AS status, o_orderpriority AS priority, year(o_orderdate)::INT AS y, quarter(o_orderdate)::INT AS q FROM orders", ("status", "priority", "y", "q"), S.orders_mixed),
    "customer": ("SELECT c_custkey AS id, c_mktsegment AS segment, c_nationkey AS nation, n_regionkey AS region, floor(c_acctbal / 2000)::BIGINT AS balance FROM customer JOIN nation ON c_nationkey = n_nationkey", ("segment", "nation", "region", "balance"), S.customer_hier),
    "lineitem": ("SELECT l_returnflag AS flag, l_linestatus AS status, (l_quantity <= 25)::INT AS qty, (l_discount <= 0.05)::INT AS disc, (l_tax <= 0.04)::INT AS tax FROM lineitem", ("flag", "status", "qty", "disc", "tax"), S.lineitem_flags),
    "events": ("SELECT event_id AS id, event_type AS kind, (dayofweek(ts) + 1)::INT AS day, floor(hour(ts) / 6)::BIGINT AS part, floor((props ->> '$.k')::INT / 25)::BIGINT AS kb, floor(value / 100)::BIGINT AS vb FROM events", ("kind", "day", "part", "kb", "vb"), S.events_cat),
    "documents": ("SELECT d.doc_id AS id, lang, floor(log10(n_chars))::INT AS size, quality::INT AS quality, toxic::INT AS toxic FROM documents d LEFT JOIN labels l ON d.doc_id = l.doc_id", ("lang", "size", "quality", "toxic"), S.documents_missing),
    "embedding_bits": ("SELECT vec_id AS id, " + ", ".join(f"(embedding[{i + 1}] >= 0)::INT AS b{i}" for i in range(8)) + " FROM embeddings", tuple(f"b{i}" for i in range(8)), S.embedding_bits),
}


def _atoms(name: str) -> str:
    sql, cols, _ = TABLES[name]
    c, order = ", ".join(cols), ", ".join(f"{x} NULLS FIRST" for x in cols)
    return f"t AS ({sql}), a AS (SELECT {c}, count(*) AS cnt, row_number() OVER (ORDER BY {order}) AS i FROM t GROUP BY {c})"


def _num(cols: tuple[str, ...], weights: dict[str, int] | None = None, as_value: bool = False) -> str:
    one = "CASE WHEN l.{c} IS NOT DISTINCT FROM r.{c} THEN 0 ELSE 2 END" if as_value else "CASE WHEN l.{c} IS NULL OR r.{c} IS NULL THEN 1 WHEN l.{c} = r.{c} THEN 0 ELSE 2 END"
    return "(" + " + ".join(f"{(weights or {}).get(c, 1)} * ({one.format(c=c)})" for c in cols) + ")"


def _pairs(name: str, **kw) -> str:
    """All pairs of atoms i <= j with the number w of object pairs and the numerator."""
    cols = TABLES[name][1]
    return _atoms(name) + f", p AS (SELECT l.i AS i, r.i AS j, CASE WHEN l.i = r.i THEN l.cnt * (l.cnt - 1) // 2 ELSE l.cnt * r.cnt END::HUGEINT AS w, {_num(cols, **kw)} AS num FROM a l JOIN a r ON l.i <= r.i)"


def _den(name: str, weights: dict[str, int] | None = None) -> int:
    return 2 * sum((weights or {}).get(c, 1) for c in TABLES[name][1])


def _labels(name: str) -> Callable[..., LabelTable]:
    return TABLES[name][2]


def _add(name: str, sql: str | None = None):
    def put(f):
        Q[name] = f
        if sql:
            SQL[name] = sql
        return f

    return put


_LONG = "bigint"

for _n in ("orders", "customer", "lineitem", "events", "documents", "embedding_bits"):
    _t, _c, _f = TABLES[_n]
    _add(f"atoms_{_n}", f"SELECT {', '.join(_c)}, count(*) AS cnt FROM ({_t}) GROUP BY ALL")(lambda s, d, f=_f: collapse(f(s, d)))
    _add(f"input_summary_{_n}", " UNION ALL ".join(f"SELECT '{c}' AS src, count(DISTINCT {c}) AS k, count(*) - count({c}) AS n_missing FROM ({_t})" for c in _c))(lambda s, d, f=_f: f(s, d).meta().select("src", "k", "n_missing"))

for _n in ("orders", "customer", "embedding_bits", "documents"):
    _t, _c, _f = TABLES[_n]
    _cc = ", ".join("l." + c for c in _c)
    _add(
        f"incident_weight_{_n}",
        f"WITH {_atoms(_n)} SELECT {_cc}, l.cnt, sum((r.cnt - CASE WHEN l.i = r.i THEN 1 ELSE 0 END) * {_num(_c)})::BIGINT AS weight FROM a l, a r GROUP BY {_cc}, l.cnt",
    )(lambda s, d, f=_f: M.incident_weight(f(s, d)).withColumn("weight", F.col("weight").cast(_LONG)))
    _add(f"majority_bound_{_n}", f"WITH {_pairs(_n)} SELECT sum(w * least(num, {_den(_n)} - num))::BIGINT AS bound_d2 FROM p")(lambda s, d, f=_f: M.majority_bound(f(s, d)).select(F.col("bound_d2").cast(_LONG)))
    _add(f"cost_single_cluster_{_n}", f"WITH {_pairs(_n)} SELECT sum(w * num)::BIGINT AS d2 FROM p")(lambda s, d, f=_f: M.twice_cost(f(s, d), f(s, d).df.withColumn("cluster", F.lit(1))).select(F.col("d2").cast(_LONG)))
    _add(f"cost_singletons_{_n}", f"WITH {_pairs(_n)} SELECT sum(w * ({_den(_n)} - num))::BIGINT AS d2 FROM p")(lambda s, d, f=_f: M.twice_cost(f(s, d), f(s, d).df.withColumn("cluster", F.col("id"))).select(F.col("d2").cast(_LONG)))
_t, _c, _f = TABLES["lineitem"]
_add("majority_bound_lineitem", f"WITH {_pairs('lineitem')} SELECT sum(w * least(num, {_den('lineitem')} - num))::BIGINT AS bound_d2 FROM p")(lambda s, d: M.majority_bound(S.lineitem_flags(s, d)).select(F.col("bound_d2").cast(_LONG)))


def _input_sql(name: str, weights: dict[str, int] | None = None) -> str:
    """D of each input by pairs of atoms (complete labels)."""
    cols = TABLES[name][1]
    part = lambda c: " + ".join(f"{(weights or {}).get(o, 1)} * ((l.{o} = r.{o}) <> (l.{c} = r.{c}))::INT" for o in cols)
    return f"WITH {_atoms(name)} " + " UNION ALL ".join(f"SELECT '{c}' AS src, sum(l.cnt * r.cnt * ({part(c)}))::BIGINT AS d FROM a l JOIN a r ON l.i < r.i" for c in cols)


for _n in ("orders", "customer", "lineitem", "embedding_bits"):
    _add(f"input_costs_{_n}", _input_sql(_n))(lambda s, d, f=TABLES[_n][2]: P.input_costs(f(s, d)).select("src", (F.col("d2") / 2).cast(_LONG).alias("d")))
    _add(f"best_input_{_n}", f"SELECT src, d FROM ({_input_sql(_n)}) ORDER BY d, src LIMIT 1")(lambda s, d, f=TABLES[_n][2]: P.input_costs(f(s, d)).select(F.min_by("src", F.struct("d2", "src")).alias("src"), (F.min("d2") / 2).cast(_LONG).alias("d")))
_add("best_input_weighted_customer", f"SELECT src, d FROM ({_input_sql('customer', {'segment': 3})}) ORDER BY d, src LIMIT 1")(
    lambda s, d: P.input_costs(S.customer_hier(s, d, weights={"segment": 3})).select(F.min_by("src", F.struct("d2", "src")).alias("src"), (F.min("d2") / 2).cast(_LONG).alias("d"))
)


def _matrix_sql(name: str) -> str:
    cols = TABLES[name][1]
    return f"WITH {_atoms(name)} " + " UNION ALL ".join(f"SELECT '{x}' AS src_a, '{y}' AS src_b, sum(l.cnt * r.cnt * ((l.{x} = r.{x}) <> (l.{y} = r.{y}))::INT)::BIGINT AS disagreements FROM a l JOIN a r ON l.i < r.i" for i, x in enumerate(cols) for y in cols[i + 1 :])


for _n in ("orders", "events", "customer"):
    _add(f"disagreement_matrix_{_n}", _matrix_sql(_n))(lambda s, d, f=TABLES[_n][2]: M.disagreement_matrix(f(s, d)).withColumn("disagreements", F.col("disagreements").cast(_LONG)))
_add("disagreement_two_inputs_orders", f"WITH {_atoms('orders')} SELECT sum(l.cnt * r.cnt * ((l.status = r.status) <> (l.y = r.y))::INT)::BIGINT AS disagreements FROM a l JOIN a r ON l.i < r.i")(
    lambda s, d: M.disagreements(S.orders_mixed(s, d).df, "status", "y").select(F.col("disagreements").cast(_LONG))
)
_add("contingency_sets_orders", f"SELECT status, y, count(*) AS n, grouping(status, y)::BIGINT AS level FROM ({TABLES['orders'][0]}) GROUP BY GROUPING SETS ((status, y), (status), (y), ())")(
    lambda s, d: M.contingency(S.orders_mixed(s, d).df, "status", "y").withColumn("level", F.col("level").cast(_LONG))
)
_add("label_freq_orders", " UNION ALL ".join(f"SELECT '{c}' AS src, {c}::VARCHAR AS label, count(*) AS n FROM ({TABLES['orders'][0]}) GROUP BY {c}" for c in TABLES["orders"][1]))(lambda s, d: M.label_frequencies(S.orders_mixed(s, d)))
_add("label_cube_orders", f"SELECT status, priority, count(*) AS n FROM ({TABLES['orders'][0]}) GROUP BY CUBE (status, priority)")(lambda s, d: S.orders_mixed(s, d).df.cube("status", "priority").agg(F.count("*").alias("n")))
_add("zero_groups_customer", f"SELECT id, min(id) OVER (PARTITION BY segment, nation, region, balance) AS cluster FROM ({TABLES['customer'][0]})")(lambda s, d: P.zero_distance_groups(S.customer_hier(s, d)).assignment())


def _class_pairs(name: str, where: str = "") -> str:
    """Members of the classes of equal tuples, and pairs of classes, which their least ids stand for."""
    t, cols, _ = TABLES[name]
    same = " AND ".join(f"t.{c} IS NOT DISTINCT FROM k.{c}" for c in cols)
    own = " + ".join(f"CASE WHEN t.{c} IS NULL THEN 1 ELSE 0 END" for c in cols)
    return f"""WITH t AS ({t}), k AS (SELECT {', '.join(cols)}, min(id) AS id FROM t GROUP BY ALL)
      SELECT 'member' AS kind, t.id AS u, k.id AS v, ({own})::BIGINT AS num FROM t JOIN k ON {same}
      UNION ALL SELECT 'pair', l.id, r.id, {_num(cols)}::BIGINT FROM k l JOIN k r ON l.id < r.id {where}"""


_add("pair_distance_embedding_bits", _class_pairs("embedding_bits"))(lambda s, d: M.class_pairs(S.embedding_bits(s, d)))
_add("pair_distance_customer_sparse", _class_pairs("customer", f"WHERE {_num(TABLES['customer'][1])} < 4"))(lambda s, d: M.class_pairs(S.customer_hier(s, d), 0.5))
_add("pair_distance_documents_sparse", _class_pairs("documents", f"WHERE {_num(TABLES['documents'][1])} < 4"))(lambda s, d: M.class_pairs(S.documents_missing(s, d), 0.5))
_add("missing_as_value_documents", f"WITH {_pairs('documents', as_value=True)} SELECT sum(w * least(num, 8 - num))::BIGINT AS bound_d2 FROM p")(
    lambda s, d: M.majority_bound(S.documents_missing(s, d, missing="as_value")).select(F.col("bound_d2").cast(_LONG))
)
_add("cost_by_lang_documents", f"WITH {_pairs('documents')} SELECT sum(p.w * CASE WHEN x.lang = z.lang THEN num ELSE 8 - num END)::BIGINT AS d2 FROM p JOIN a x ON p.i = x.i JOIN a z ON p.j = z.i")(
    lambda s, d: M.twice_cost(S.documents_missing(s, d), S.documents_missing(s, d).df.withColumn("cluster", F.col("lang"))).select(F.col("d2").cast(_LONG))
)
_add("cost_by_lang_as_value_documents", f"WITH {_pairs('documents', as_value=True)} SELECT sum(p.w * CASE WHEN x.lang = z.lang THEN num ELSE 8 - num END)::BIGINT AS d2 FROM p JOIN a x ON p.i = x.i JOIN a z ON p.j = z.i")(
    lambda s, d: M.twice_cost(S.documents_missing(s, d, missing="as_value"), S.documents_missing(s, d).df.withColumn("cluster", F.col("lang"))).select(F.col("d2").cast(_LONG))
)


def _copies(s, d):
    one = S.customer_hier(s, d, weights={"segment": 3})
    two = replicate(S.customer_hier(s, d), {"segment": 3})
    cost = lambda t: M.twice_cost(t, t.df.withColumn("cluster", F.col("nation"))).select(F.col("d2").cast(_LONG))
    return cost(one).withColumn("form", F.lit("weight")).unionByName(cost(two).withColumn("form", F.lit("copies")))


_w3 = {"segment": 3}
_cw = f"WITH {_pairs('customer', weights=_w3)}, c AS (SELECT sum(p.w * CASE WHEN x.nation = z.nation THEN num ELSE 12 - num END)::BIGINT AS d2 FROM p JOIN a x ON p.i = x.i JOIN a z ON p.j = z.i) SELECT d2, form FROM c, (VALUES ('weight'), ('copies')) f(form)"
_add("weights_as_copies_customer", _cw)(_copies)


def _hierarchy(s, d):
    c = S.load(s, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_nationkey").alias("nation"))
    t = add_hierarchy(labels_from_columns(c, "id", ["nation"]), "nation", S.load(s, d, "nation").select("n_nationkey", "n_regionkey"), "region")
    return M.disagreement_matrix(t).withColumn("disagreements", F.col("disagreements").cast(_LONG))


_add("hierarchy_customer_region", "WITH t AS (SELECT c_custkey AS id, c_nationkey AS nation, n_regionkey AS region FROM customer JOIN nation ON c_nationkey = n_nationkey) SELECT 'nation' AS src_a, 'region' AS src_b, count(*) AS disagreements FROM t l JOIN t r ON l.id < r.id WHERE (l.nation = r.nation) <> (l.region = r.region)")(_hierarchy)


def _federated(s, d):
    a = labels_from_columns(S.load(s, d, "customer").select(F.col("c_custkey").alias("id"), F.col("c_mktsegment").alias("segment")), "id", ["segment"])
    o = S.load(s, d, "orders").groupBy(F.col("o_custkey").alias("id")).agg(F.least(F.count("*"), F.lit(12)).alias("n_orders"), F.year(F.max("o_orderdate")).alias("last_year"))
    b = labels_from_columns(o, "id", ["n_orders", "last_year"])
    t = federate({"a": a, "b": b}, "salt")
    return M.disagreement_matrix(t).withColumn("disagreements", F.col("disagreements").cast(_LONG))


_fed = "o AS (SELECT o_custkey AS id, least(count(*), 12) AS n_orders, year(max(o_orderdate)) AS last_year FROM orders GROUP BY o_custkey), t AS (SELECT coalesce(c.c_custkey, o.id) AS id, c_mktsegment AS a__segment, n_orders AS b__n_orders, last_year AS b__last_year FROM customer c FULL JOIN o ON c.c_custkey = o.id)"
_add("federated_customer_orders", f"WITH {_fed} " + " UNION ALL ".join(f"SELECT '{x}' AS src_a, '{y}' AS src_b, count(*) AS disagreements FROM t l JOIN t r ON l.id < r.id WHERE (l.{x} = r.{x}) <> (l.{y} = r.{y})" for x, y in (("a__segment", "b__n_orders"), ("a__segment", "b__last_year"), ("b__n_orders", "b__last_year"))))(_federated)
_add("bin_log_documents", "SELECT doc_id AS id, CASE WHEN n_chars > 0 THEN floor(log10(n_chars))::INT ELSE -1 END AS size FROM documents")(lambda s, d: bin_numeric(S.load(s, d, "documents").select(F.col("doc_id").alias("id"), "n_chars"), "n_chars", "log", name="size").select("id", "size"))
_width = "WITH m AS (SELECT min(o_totalprice) lo, max(o_totalprice) hi FROM orders) SELECT o_orderkey AS id, (" + " + ".join(f"(o_totalprice >= lo + (hi - lo) * {i} / 10)::INT" for i in range(1, 10)) + ")::INT AS price FROM orders, m"
_add("bin_width_orders", _width)(lambda s, d: bin_numeric(S.load(s, d, "orders").select(F.col("o_orderkey").alias("id"), "o_totalprice"), "o_totalprice", "width", 10, "price").select("id", "price"))

# --- evaluation --------------------------------------------------------------------------------------------------------

_ec = "SELECT event_id AS id, floor(value / 100)::BIGINT AS cluster, event_type AS class FROM events"


def _event_clusters(s, d):
    return S.load(s, d, "events").select(F.col("event_id").alias("id"), F.floor(F.col("value") / 100).alias("cluster"), F.col("event_type").alias("class"))


_add("impurity_events", f"SELECT sum(s)::BIGINT AS n, sum(s - m)::BIGINT AS minority FROM (SELECT cluster, sum(c) AS s, max(c) AS m FROM (SELECT cluster, class, count(*) AS c FROM ({_ec}) GROUP BY ALL) GROUP BY cluster)")(lambda s, d: M.impurity(_event_clusters(s, d), "cluster", "class").select("n", "minority"))
_add("confusion_events", f"SELECT class, cluster, count(*) AS n FROM ({_ec}) GROUP BY ALL")(lambda s, d: M.confusion(_event_clusters(s, d), "cluster", "class"))
_add("pair_agreement_events", f"WITH t AS ({_ec}), q AS (SELECT cluster, class, count(*) n FROM t GROUP BY ALL), a AS (SELECT cluster, class, n, row_number() OVER () AS i FROM q) SELECT sum(l.n * r.n)::BIGINT AS disagreements FROM a l JOIN a r ON l.i < r.i WHERE (l.cluster = r.cluster) <> (l.class = r.class)")(lambda s, d: M.disagreements(_event_clusters(s, d), "cluster", "class").select(F.col("disagreements").cast(_LONG)))
_small = f"WITH t AS ({TABLES['documents'][0]}), g AS (SELECT id, count(*) OVER (PARTITION BY lang, size, quality, toxic) AS size_of FROM t) SELECT id, size_of FROM g WHERE size_of <= 8"


def _small_clusters(s, d):
    t = S.documents_missing(s, d)
    keyed = t.df.withColumn("cluster", F.concat_ws("|", *(F.coalesce(F.col(c).cast("string"), F.lit("-")) for c in t.sources)))
    return M.outliers(keyed.select("id", "cluster"), 8).select("id", F.col("size").alias("size_of"))


_add("small_clusters_documents", _small)(_small_clusters)

_model = "m AS (SELECT status || '|' || priority AS cluster, * FROM t WHERE id % 10 = 0)"
_gain = " + ".join(f"(CASE WHEN t.{c} = m.{c} THEN -1 ELSE 1 END)" for c in TABLES["orders"][1])
_costs = f"WITH t AS ({TABLES['orders'][0]}), {_model}, g AS (SELECT t.id, m.cluster, sum({_gain})::BIGINT AS gain FROM t, m GROUP BY ALL)"


def _orders_model(s, d):
    t = S.orders_mixed(s, d)
    m = t.df.filter("id % 10 = 0").withColumn("cluster", F.concat_ws("|", "status", "priority"))
    return t, m


def _node_costs(s, d):
    t, m = _orders_model(s, d)
    part = LabelTable(t.df.filter("id % 50 = 1"), "id", t.sources, t.weights)
    return M.assignment_costs(part, M.histograms(m, t.sources))


_add("node_cluster_cost_orders", f"{_costs}, h AS (SELECT DISTINCT t.id, m.cluster FROM t JOIN m ON " + " OR ".join(f"t.{c} = m.{c}" for c in TABLES["orders"][1]) + " WHERE t.id % 50 = 1) SELECT h.id, h.cluster, gain FROM h JOIN g ON h.id = g.id AND h.cluster = g.cluster")(_node_costs)


def _all_node_costs(s, d):
    t, m = _orders_model(s, d)
    return M.assignment_costs(t, M.histograms(m, t.sources))


_add("node_cluster_cost_all_orders", f"{_costs}, h AS (SELECT DISTINCT t.id, m.cluster FROM t JOIN m ON " + " OR ".join(f"t.{c} = m.{c}" for c in TABLES["orders"][1]) + ") SELECT h.id, h.cluster, gain FROM h JOIN g ON h.id = g.id AND h.cluster = g.cluster")(_all_node_costs)


def _frozen(s, d):
    t, m = _orders_model(s, d)
    code = m.groupBy(*t.sources, "cluster").agg(F.count("*").alias("cnt"))
    from pyspark.sql import Window

    code = code.withColumn("cluster", F.dense_rank().over(Window.orderBy("cluster")).cast("long"))
    return P.frozen_assignment(t.df, t, code).select("id", "cluster")


_add("assign_frozen_model_orders", f"{_costs}, b AS (SELECT id, arg_min(cluster, (gain, cluster)) AS c, min(gain) AS gain FROM g GROUP BY id), r AS (SELECT cluster, dense_rank() OVER (ORDER BY cluster) AS k FROM (SELECT DISTINCT cluster FROM m)) SELECT b.id, CASE WHEN b.gain < 0 THEN r.k END AS cluster FROM b JOIN r ON b.c = r.cluster")(_frozen)

# --- worked example ----------------------------------------------------------------------------------------------------

_FIG = ("c1", "c2", "c3")
_example = method_queries.Proof(f"t AS ({S.EXAMPLE_SQL}), a AS (SELECT c1, c2, c3, count(*) AS cnt, row_number() OVER (ORDER BY c1, c2, c3) AS i FROM t GROUP BY c1, c2, c3)", _FIG, _num(_FIG), 6)
for _m, _call in {"best_input": P.best_input, "average_merge": P.average_merge, "center_splitting": P.center_splitting, "ball_carving_040": lambda t: P.ball_carving(t, 0.4), "ball_carving_025": P.ball_carving, "local_moves": P.local_moves}.items():
    _add(f"fig_example_{_m}", _example.atoms(_example.frag(_m, "z")))(lambda s, d, c=_call: method_queries.plain_atoms(c(S.lineitem_example(s, d))))
_add("fig_example_distances", f"{_example.base} SELECT x AS u, y AS v, num, w FROM d WHERE x < y")(
    lambda s, d: M.pair_distances(S.lineitem_example(s, d)).select((F.col("u") + 1).alias("u"), (F.col("v") + 1).alias("v"), "num", (F.col("wu") * F.col("wv")).alias("w"))
)
_three = {"all_singletons": (P.all_singletons, _example.parts["all_singletons"]), "single_cluster": (P.single_cluster, _example.parts["single_cluster"]), "zero_distance_groups": (P.zero_distance_groups, "{o} AS (SELECT i, i AS c, false AS split FROM a)")}
_add("fig_example_costs", f"{_example.base}, {', '.join(f.replace('{o}', m) for m, (_, f) in _three.items())} " + " UNION ALL ".join(f"SELECT '{m}' AS method, d2 FROM ({cost_sql(6, m)})" for m in _three))(
    lambda s, d: reduce(DataFrame.unionByName, [P.report(f(S.lineitem_example(s, d))).select("method", F.col("d2").cast(_LONG)) for f, _ in _three.values()])
)
_region = "r AS (SELECT n_regionkey AS r, count(*) AS s FROM customer JOIN nation ON c_nationkey = n_nationkey GROUP BY ALL), b AS (SELECT m.m, r.r, r.s, s * (s - 1) // 2 AS inside FROM r, (VALUES (3), (4), (5)) m(m) WHERE r < m)"


def _tight(s, d):
    rows = []
    for m in (3, 4, 5):
        t, blocks = S.tight_instance(s, d, m)
        best = P.input_costs(t).agg((F.min("d2") / 2).cast(_LONG).alias("d_best"))
        rows.append(best.crossJoin(M.twice_cost(t, blocks, "block")).select(F.lit(m).alias("m"), "n", "d_best", (F.col("d2") / 2).cast(_LONG).alias("d_opt")))
    return reduce(DataFrame.unionByName, rows)


_add("tight_instance_ratio", f"WITH {_region}, w AS (SELECT m, sum(s)::BIGINT AS n, sum(inside)::BIGINT AS d_opt FROM b GROUP BY m) SELECT m, n, min((m - 1) * inside + d_opt - inside)::BIGINT AS d_best, d_opt FROM b JOIN w USING (m) GROUP BY ALL")(_tight)

# --- methods on the tables ---------------------------------------------------------------------------------------------

method_queries.register(_add, TABLES, _den, _num, _atoms)

_entropy = " UNION ALL ".join(
    f"SELECT '{c}' AS src, count(*) AS k, (SELECT count(*) FROM o) - sum(n)::BIGINT AS n_missing, max(n) / sum(n) AS max_share, round(ln(sum(n)) - sum(n * ln(n)) / sum(n), 9) AS entropy FROM (SELECT {c}, count(*) AS n FROM o WHERE {c} IS NOT NULL GROUP BY {c})"
    for c in TABLES["orders"][1]
)
_add("input_entropy_orders", f"WITH o AS ({TABLES['orders'][0]}) {_entropy}")(lambda s, d: describe_inputs(S.orders_mixed(s, d)).withColumn("entropy", F.round("entropy", 9)))
_add("encode_orders", " UNION ALL ".join(f"SELECT '{c}' AS src, {c}::VARCHAR AS label, dense_rank() OVER (ORDER BY {c}::VARCHAR)::INT AS code FROM (SELECT DISTINCT {c} FROM ({TABLES['orders'][0]}))" for c in TABLES["orders"][1]))(lambda s, d: encode(S.orders_mixed(s, d))[1])
_add("pair_disagrees_customer", f"WITH q AS (SELECT segment, balance, count(*) AS n FROM ({TABLES['customer'][0]}) GROUP BY ALL) SELECT (sum(x) + sum(y) - 2 * sum(xy))::BIGINT // 2 AS disagreements FROM (SELECT n * n AS xy, 0 AS x, 0 AS y FROM q UNION ALL SELECT 0, sum(n) * sum(n), 0 FROM q GROUP BY segment UNION ALL SELECT 0, 0, sum(n) * sum(n) FROM q GROUP BY balance)")(
    lambda s, d: _by_pairs(S.customer_hier(s, d))
)


def _by_pairs(t: LabelTable) -> DataFrame:
    """Disagreements of two inputs by looking at every pair of atoms; the SQL counts them from cluster sizes."""
    a = collapse(t).withColumn("h", F.struct(*t.sources))
    l, r = a.alias("l"), a.alias("r")
    apart = pair_disagrees(F.col("l.segment"), F.col("r.segment"), F.col("l.balance"), F.col("r.balance"))
    return l.join(r, F.col("l.h") < F.col("r.h")).agg(F.sum(apart * F.col("l.cnt") * F.col("r.cnt")).alias("disagreements"))


_jn = "WITH t AS ({t}), a AS (SELECT {c}, row_number() OVER (ORDER BY {c}) - 1 AS i FROM (SELECT DISTINCT {c} FROM t)), s AS (SELECT l.i AS u, r.i AS v, ({agree})::BIGINT AS agree FROM a l JOIN a r ON l.i < r.i)"
_cust = _jn.format(t=TABLES["customer"][0], c=", ".join(TABLES["customer"][1]), agree=" + ".join(f"(l.{c} = r.{c})::INT" for c in TABLES["customer"][1]))
_add("jaccard_neighbours_customer", f"{_cust} SELECT u, v, agree FROM s WHERE agree >= 0.6 * (8 - agree)")(lambda s, d: B.jaccard_neighbours(S.customer_hier(s, d), 0.6))
_line = _jn.format(t=TABLES["lineitem"][0], c=", ".join(TABLES["lineitem"][1]), agree=" + ".join(f"(l.{c} = r.{c})::INT" for c in TABLES["lineitem"][1]))
_add("common_neighbour_links_lineitem", f"{_line}, n AS (SELECT u, v FROM s WHERE agree >= 0.6 * (10 - agree)), b AS (SELECT u, v FROM n UNION ALL SELECT v, u FROM n), f AS (SELECT * FROM b UNION ALL SELECT DISTINCT u, u FROM b) SELECT x.u AS u, y.u AS v, count(*) AS links FROM f x JOIN f y ON x.v = y.v AND x.u < y.u GROUP BY ALL")(lambda s, d: B.common_neighbour_links(B.jaccard_neighbours(S.lineitem_flags(s, d), 0.6)))

# --- joins and windows of the user surface -----------------------------------------------------------------------------

_add("rows_outside_sample_orders", "SELECT o_orderkey AS id FROM orders WHERE o_orderkey % 10 <> 0")(lambda s, d: S.orders_mixed(s, d).df.alias("l").join(S.orders_mixed(s, d).df.filter("id % 10 = 0"), "id", "left_anti").select("id"))
_add("cluster_coverage_customer", f"WITH g AS (SELECT segment, nation, region, balance, count(*) AS n FROM ({TABLES['customer'][0]}) GROUP BY ALL) SELECT n, count(*) AS clusters, sum(n)::BIGINT AS members FROM g GROUP BY n")(lambda s, d: collapse(S.customer_hier(s, d)).groupBy(F.col("cnt").alias("n")).agg(F.count("*").alias("clusters"), F.sum("cnt").alias("members")))


def _event_stream(s, d):
    """Events as a stream, the labels and a frozen model of one event in ten, whose clusters are the days."""
    labels = S.events_cat(s, d)
    model = collapse(LabelTable(labels.df.filter("id % 10 = 0"), "id", labels.sources, labels.weights)).withColumn("cluster", F.col("day").cast("long"))
    raw = s.readStream.schema(S.load(s, d, "events").schema).parquet(f"{d}/events.parquet*").withColumn("ts", F.col("ts").cast("timestamp"))
    return T.event_labels(raw), labels, model


def _stream_windows(s, d):
    """The windowed assignment of events, replayed as a stream; equals the batch."""
    rows, labels, model = _event_stream(s, d)
    out = T.run_available(T.window_counts(T.assign_stream(rows, labels, model), "1 day"), f"partfuse_windows_{uuid.uuid4().hex}", "complete")
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "cluster", "n")


def _stream_histograms(s, d):
    """Label counts by cluster that a stream keeps as it assigns events."""
    rows, labels, model = _event_stream(s, d)
    return T.run_available(T.running_histograms(T.assign_stream(rows, labels, model), labels.sources), f"partfuse_hist_{uuid.uuid4().hex}", "complete")


def _stream_known(s, d):
    """Events by the cluster of exactly their tuple in the frozen model, by a join of the stream with a table; the stream keeps counts, not rows."""
    rows, labels, model = _event_stream(s, d)
    return T.run_available(T.known_counts(T.with_known_clusters(rows, labels, model)), f"partfuse_known_{uuid.uuid4().hex}", "complete")


_sgn = " + ".join(f"CASE WHEN f.{c} = m.{c} THEN -1 ELSE 1 END" for c in TABLES["events"][1])
_ev, _evc = TABLES["events"][0].replace("event_id AS id", "event_id AS id, strftime(ts, '%Y-%m-%d') AS d"), TABLES["events"][1]
_streamed = f"""WITH t AS ({_ev}), m AS (SELECT {', '.join(_evc)}, count(*) AS cnt FROM t WHERE id % 10 = 0 GROUP BY ALL),
      f AS (SELECT {', '.join(_evc)}, row_number() OVER () AS i FROM t GROUP BY {', '.join(_evc)}),
      g AS (SELECT i, m.day AS c, sum(m.cnt * ({_sgn})) AS gain FROM f, m GROUP BY ALL), b AS (SELECT i, arg_min(c, (gain, c)) AS c, min(gain) AS gain FROM g GROUP BY i),
      s AS (SELECT t.*, CASE WHEN b.gain < 0 THEN b.c ELSE -1 END::BIGINT AS cluster FROM t JOIN f ON {' AND '.join(f't.{c} = f.{c}' for c in _evc)} JOIN b USING (i))"""
_add("stream_window_events", f"{_streamed} SELECT d AS day, cluster, count(*) AS n FROM s GROUP BY ALL")(_stream_windows)
_add("stream_histograms_events", f"{_streamed} " + " UNION ALL ".join(f"SELECT cluster, '{c}' AS src, {c}::VARCHAR AS label, count(*) AS cnt FROM s WHERE cluster >= 0 GROUP BY ALL" for c in _evc))(_stream_histograms)
_add("stream_static_join_events", f"{_streamed} SELECT coalesce(m.day, -1)::BIGINT AS cluster, count(*) AS n FROM t LEFT JOIN m ON {' AND '.join(f't.{c} = m.{c}' for c in _evc)} GROUP BY ALL")(_stream_known)


def _sql_impurity(s, d):
    from .sql import impurity_sql

    _event_clusters(s, d).createOrReplaceTempView("pf_events")
    return s.sql(impurity_sql("pf_events", "cluster", "class"))


_add("impurity_sql_events", SQL["impurity_events"].replace("SELECT sum(s)::BIGINT AS n, sum(s - m)::BIGINT AS minority", "SELECT sum(s)::BIGINT AS n, sum(s - m)::BIGINT AS minority, 100.0::DOUBLE * sum(s - m) / sum(s) AS impurity"))(_sql_impurity)


def _sql_disagreements(s, d):
    from .sql import disagreements_sql

    S.orders_mixed(s, d).df.createOrReplaceTempView("pf_orders")
    return s.sql(disagreements_sql("pf_orders", "status", "y")).select(F.col("disagreements").cast(_LONG))


_add("disagreements_sql_orders", SQL["disagreement_two_inputs_orders"])(_sql_disagreements)


def _sql_confusion(s, d):
    from .sql import confusion_sql

    _event_clusters(s, d).createOrReplaceTempView("pf_events")
    return s.sql(confusion_sql("pf_events", "cluster", "class"))


_add("confusion_rollup_events", f"SELECT class, cluster, count(*) AS n FROM ({_ec}) GROUP BY ROLLUP (class, cluster)")(_sql_confusion)


def _sql_optimum(s, d):
    from .sql import optimum_by_sql

    return optimum_by_sql(s, S.lineitem_example(s, d)).select(F.col("d2").cast(_LONG).alias("d2"), F.col("partitions").cast("int").alias("partitions"))


_add("fig_example_optimum", f"""{_example.base}, g(n, cs, top) AS (SELECT 1, [1], 1 UNION ALL SELECT n + 1, list_append(cs, c), greatest(top, c) FROM g, generate_series(1, 9) s(c) WHERE n < (SELECT count(*) FROM a) AND c <= top + 1),
      p AS (SELECT cs, row_number() OVER () AS part FROM g WHERE n = (SELECT count(*) FROM a)),
      e AS (SELECT part, sum(CASE WHEN cs[x] = cs[y] THEN num ELSE 6 - num END * w)::BIGINT AS d2 FROM p, d WHERE x < y GROUP BY part) SELECT d2, count(*)::INT AS partitions FROM e GROUP BY d2 ORDER BY d2 LIMIT 1""")(_sql_optimum)


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Orders fused by average merging and improved by local moves: labels, cnt and cluster of every tuple, with k and D."""
    r = P.refine(P.average_merge(S.orders_mixed(spark, sf_dir)))
    cost = M.twice_cost(r.labels, r.atoms, n="cnt").select("k", (F.col("d2") / 2).cast(_LONG).alias("d_total"))
    return r.atoms.select(*r.labels.sources, "cnt", "cluster").crossJoin(F.broadcast(cost))
