"""SQL that solves the methods on its own: recursion over atoms and plain enumeration of their pairs, for the oracle queries.

Every builder expects the relations ``a`` (label columns, cnt, i from 1 in the order of the tuples) and ``d`` (x, y, num, w for every ordered pair
x <> y of atoms), and gives relations that end in one of atoms with their cluster: (i, c, split).  A cluster is named by its least atom.
"""

from __future__ import annotations


def pairs_of_atoms(num: str) -> str:
    """d from a; num is the numerator of the distance over the aliases l and r."""
    return f"d AS MATERIALIZED (SELECT l.i AS x, r.i AS y, ({num})::BIGINT AS num, l.cnt * r.cnt AS w, r.cnt AS wy FROM a l JOIN a r ON l.i <> r.i)"


def named(source: str, out: str) -> str:
    """Clusters of (i, c, split) named by their least atom."""
    return f"{out} AS (SELECT i, min(i) OVER (PARTITION BY c) AS c, split FROM {source})"


def average_merge(den: int, out: str, k: int = 1, stop: str = "2 * s < {den} * n") -> str:
    """Merges of the pair with the least mean distance while the test holds."""
    test = stop.format(den=den)
    return f"""
    {out}_m(step, i, c) AS (
      SELECT 0, i, i FROM a
      UNION ALL
      SELECT m.step + 1, m.i, CASE WHEN m.c = b.q THEN b.p ELSE m.c END FROM {out}_m m, (
        SELECT p, q FROM (SELECT u.c AS p, v.c AS q, sum(d.w * d.num) AS s, sum(d.w) AS n FROM d JOIN {out}_m u ON u.i = d.x JOIN {out}_m v ON v.i = d.y WHERE u.c < v.c GROUP BY ALL)
        WHERE {test} AND (SELECT count(DISTINCT c) FROM {out}_m) > {k} ORDER BY s::DOUBLE / n::DOUBLE, p, q LIMIT 1) b),
    {out} AS (SELECT i, c, false AS split FROM {out}_m WHERE step = (SELECT max(step) FROM {out}_m))"""


def ball_carving(den: int, alpha: tuple[int, int], out: str, keep_atoms: bool = False, own: str = "0") -> str:
    """Balls of radius 1/2 around free atoms in the order of their incident weight; alpha is a fraction; own: numerator of two copies (over a)."""
    p, q = alpha
    return f"""
    {out}_o AS MATERIALIZED (SELECT i, cnt, inside, row_number() OVER (ORDER BY inside + coalesce(others, 0), i) AS place FROM (
      SELECT a.i, a.cnt, ({own}) * (a.cnt - 1) AS inside, (SELECT sum(d.num * d.wy) FROM d WHERE d.x = a.i) AS others FROM a)),
    {out}_b(step, i, c, split) AS (
      SELECT 0, i, NULL::BIGINT, false FROM a
      UNION ALL
      SELECT s.step + 1, s.i, CASE WHEN s.i = z.u OR (z.ok AND n.x IS NOT NULL AND s.c IS NULL) THEN z.u ELSE s.c END, CASE WHEN s.i = z.u THEN NOT z.ok AND z.cnt > 1 AND {str(not keep_atoms).lower()} ELSE s.split END
      FROM {out}_b s, (
        SELECT f.u, f.cnt, (coalesce(sum(d.num * d.wy), 0) + f.inside) * {q} <= {p} * {den} * (coalesce(sum(d.wy), 0) + f.cnt - 1) AS ok
        FROM (SELECT o.i AS u, o.cnt, o.inside FROM {out}_b b JOIN {out}_o o USING (i) WHERE b.c IS NULL ORDER BY o.place LIMIT 1) f
        LEFT JOIN (SELECT d.* FROM d JOIN {out}_b b ON b.i = d.y WHERE b.c IS NULL AND 2 * d.num <= {den}) d ON d.x = f.u GROUP BY f.u, f.cnt, f.inside) z
      LEFT JOIN d n ON n.x = z.u AND n.y = s.i AND 2 * n.num <= {den}),
    {out}_e AS (SELECT i, c, split FROM {out}_b WHERE step = (SELECT max(step) FROM {out}_b)), {named(out + "_e", out)}"""


def center_splitting(den: int, out: str, most: int = 200) -> str:
    """Far centres; the partition before the first one that is no cheaper."""
    return f"""
    {out}_c(n, cs) AS (
      SELECT 2::BIGINT, [x, y] FROM (SELECT x, y FROM d WHERE x < y ORDER BY num DESC, x, y LIMIT 1)
      UNION ALL
      SELECT n + 1, list_append(cs, i) FROM (
        SELECT t.n, t.cs, d.x AS i, min(d.num) AS far FROM {out}_c t, d WHERE list_contains(t.cs, d.y) AND NOT list_contains(t.cs, d.x) AND t.n < {most} GROUP BY ALL
        ORDER BY far DESC, i LIMIT 1) WHERE far > 0),
    {out}_k AS (
      SELECT 1::BIGINT AS n, i, 1::BIGINT AS c FROM a
      UNION ALL
      SELECT t.n, d.x AS i, arg_min(d.y, (d.num, list_position(t.cs, d.y))) AS c FROM {out}_c t, d WHERE list_contains(t.cs, d.y) AND NOT list_contains(t.cs, d.x) GROUP BY ALL
      UNION ALL
      SELECT n, unnest(cs), unnest(cs) FROM {out}_c),
    {out}_p AS (SELECT n, sum(pay) AS cost FROM (
      SELECT u.n, sum(CASE WHEN u.c = v.c THEN d.num ELSE {den} - d.num END * d.w) AS pay FROM {out}_k u JOIN d ON d.x = u.i AND d.x < d.y JOIN {out}_k v ON v.i = d.y AND v.n = u.n GROUP BY ALL) GROUP BY n),
    {out}_s AS (SELECT coalesce(min(n), (SELECT max(n) + 1 FROM {out}_p)) - 1 AS n FROM (SELECT n, cost >= lag(cost) OVER (ORDER BY n) AS stop FROM {out}_p) WHERE stop),
    {out}_e AS (SELECT k.i, k.c, false AS split FROM {out}_k k JOIN {out}_s s ON k.n = s.n OR (s.n IS NULL AND k.n = 1)), {named(out + "_e", out)}"""


def local_moves(den: int, start: str, out: str) -> str:
    """Atoms in turn go to the cheapest cluster or to a new one, until all have stayed.  start: a relation (i, c); clusters are slots from 1."""
    return f"""
    {out}_0 AS (SELECT i, dense_rank() OVER (ORDER BY c) AS c FROM {start}),
    {out}_n AS (SELECT count(*) AS n FROM a),
    {out}_m(step, quiet, i, c) AS (
      SELECT 0::BIGINT, 0::BIGINT, i, c FROM {out}_0
      UNION ALL
      SELECT m.step + 1, CASE WHEN z.goal = z.mine THEN m.quiet + 1 ELSE 0 END, m.i, CASE WHEN m.i = z.v THEN z.goal ELSE m.c END FROM {out}_m m, (
        SELECT v, mine, CASE WHEN least > 0 THEN CASE WHEN alone THEN mine ELSE free END WHEN least < here THEN goal ELSE mine END AS goal FROM (
          SELECT f.v, f.mine, f.free, f.members = 1 AS alone, g.least, g.goal, CASE WHEN f.members = 1 THEN 0 ELSE g.here END AS here FROM (
            SELECT any_value(step) % any_value(n) + 1 AS v, max(CASE WHEN i = step % n + 1 THEN c END) AS mine,
              count(*) FILTER (c = (SELECT t.c FROM {out}_m t, {out}_n WHERE t.i = t.step % n + 1)) AS members,
              (SELECT min(s) FROM generate_series(1, (SELECT n FROM {out}_n)) g(s) WHERE s NOT IN (SELECT c FROM {out}_m)) AS free
            FROM {out}_m, {out}_n) f,
          (SELECT min(cost) AS least, arg_min(c, (cost, c)) AS goal, max(CASE WHEN own THEN cost END) AS here FROM (
            SELECT u.c, coalesce(sum(d.wy * (2 * d.num - {den})), 0)::BIGINT AS cost, bool_or(d.y IS NULL) AS own
            FROM {out}_m u CROSS JOIN {out}_n LEFT JOIN d ON d.y = u.i AND d.x = u.step % n + 1 GROUP BY u.c)) g)) z
      WHERE m.quiet < (SELECT n FROM {out}_n)),
    {out}_e AS (SELECT i, c, false AS split FROM {out}_m WHERE step = (SELECT max(step) FROM {out}_m)), {named(out + "_e", out)}"""


def cost(den: int, part: str, own: str = "0") -> str:
    """SELECT of k, n and d2 of a relation (i, c, split) by pairs of atoms; own: distance numerator of two copies of an atom (over alias a)."""
    return f"""SELECT (SELECT count(DISTINCT c) FILTER (NOT split) + coalesce(sum(a.cnt) FILTER (split), 0) FROM {part} JOIN a USING (i))::BIGINT AS k, (SELECT sum(cnt) FROM a)::BIGINT AS n,
      ((SELECT coalesce(sum(CASE WHEN u.c = v.c AND NOT u.split AND NOT v.split THEN d.num ELSE {den} - d.num END * d.w::HUGEINT), 0) FROM d JOIN {part} u ON u.i = d.x JOIN {part} v ON v.i = d.y WHERE d.x < d.y)
      + (SELECT coalesce(sum(a.cnt * (a.cnt - 1) // 2 * CASE WHEN p.split THEN {den} - ({own}) ELSE ({own}) END), 0) FROM a JOIN {part} p USING (i)))::BIGINT AS d2"""
