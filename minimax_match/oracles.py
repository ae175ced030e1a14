"""SQL that gives the same answers by other means, for instances with few providers a group.

The optimum has a dual: for a proper subset T of a group's providers let r be a customer's distance to the
nearest provider outside T. A distance d is impossible because of T iff the customers with r > d need more than
T has. Enumerating subsets gives the optimum exactly, at a cost of two to the number of providers.
"""

from __future__ import annotations

from minimax_match.functions import geometry as geo


def mix_sql(key: str, a: int, b: int, c: int) -> str:
    k = f"(({key})::BIGINT % {geo.PRIME})"
    return f"((({k} * {k}) % {geo.PRIME}) * {a} + {k} * {b} + {c}) % {geo.PRIME}"


def side_sql(table: str, key: str, kind: str, dim: int = 2, grp: str = "0", where: str = "true", w: str | None = None, ident: str | None = None) -> str:
    """SELECT grp, id, x0.., w of keyed points; kind is customer or provider."""
    mixes = geo.CUSTOMER_MIX if kind == "customer" else geo.PROVIDER_MIX
    weight = w or (f"1 + {mix_sql(key, *geo.DEMAND_MIX)} % 9" if kind == "customer" else f"80 + {mix_sql(key, *geo.CAPACITY_MIX)} % 40")
    axes = ", ".join(f"{mix_sql(key, *m)} AS x{i}" for i, m in enumerate(mixes[:dim]))
    return f"SELECT ({grp})::BIGINT AS grp, ({ident or key})::BIGINT AS id, {axes}, ({weight})::BIGINT AS w FROM {table} WHERE {where}"


def scaled_sql(o: str, p: str, twice_k: int) -> str:
    return f"""SELECT p.* REPLACE ((p.w * n.need * {twice_k} + 2 * b.base - 1) // (2 * b.base) AS w) FROM {p} p
    JOIN (SELECT grp, sum(w)::BIGINT AS need FROM {o} GROUP BY grp) n USING (grp)
    JOIN (SELECT grp, sum(w)::BIGINT AS base FROM {p} GROUP BY grp) b USING (grp)"""


def sites_sql(o: str, ratio: int) -> str:
    """Sites of each nation made of all parts, one for ratio of its customers."""
    axes = ", ".join(f"{mix_sql('id', *m)} AS x{i}" for i, m in enumerate(geo.PROVIDER_MIX[:2]))
    return f"""SELECT grp, id, {axes}, w FROM (
      SELECT k.grp, min(k.id)::BIGINT AS id, sum(k.w)::BIGINT AS w
      FROM ({side_sql('part', 'p_partkey', 'provider', grp='p_partkey % 25')}) k
      JOIN (SELECT grp, greatest(1, count(*) // {ratio}) AS m FROM ({o}) GROUP BY grp) n USING (grp)
      GROUP BY k.grp, (k.id // 25) % n.m)"""


def d2_sql(dim: int, o: str = "o", p: str = "p") -> str:
    return " + ".join(f"({o}.x{i} - {p}.x{i}) * ({o}.x{i} - {p}.x{i})" for i in range(dim))


def instance_sql(o: str, p: str, twice_k: int | None = 2) -> str:
    """CTEs o and p (scaled) from the two sides."""
    if twice_k is None:
        return f"o AS ({o}), p AS ({p})"
    return f"o AS ({o}), base_p AS ({p}), p AS ({scaled_sql('o', 'base_p', twice_k)})"


def dual_sql(ctes: str, cost: str, result: str = "SELECT grp, max(r)::BIGINT AS mmd FROM cum JOIN cap USING (grp, t) WHERE need > have GROUP BY grp", extra_join: str = "") -> str:
    """The optimum of each group. cost is over o and p; extra_join may bring in a cost relation."""
    return f"""
WITH {ctes}, pi AS (
  SELECT *, row_number() OVER (PARTITION BY grp ORDER BY id) - 1 AS i, count(*) OVER (PARTITION BY grp) AS m FROM p
), subsets AS (
  SELECT grp, unnest(range(0, (1::BIGINT << m) - 1)) AS t FROM (SELECT DISTINCT grp, m FROM pi WHERE grp IN (SELECT grp FROM o))
), cap AS (
  SELECT s.grp, t, coalesce(sum(w) FILTER ((t >> i) & 1 = 1), 0) AS have FROM subsets s JOIN pi USING (grp) GROUP BY s.grp, t
), pair AS (
  SELECT o.grp, o.id, o.w, p.i, ({cost})::BIGINT AS c FROM o JOIN pi p ON o.grp = p.grp {extra_join}
), reach AS (
  SELECT s.grp, t, id, any_value(w) AS w, min(c) AS r FROM subsets s JOIN pair USING (grp) WHERE (t >> i) & 1 = 0 GROUP BY s.grp, t, id
), cum AS (
  SELECT grp, t, r, sum(w) OVER (PARTITION BY grp, t ORDER BY r DESC RANGE UNBOUNDED PRECEDING) AS need FROM reach
)
{result}"""


def greedy_sql(ctes: str, dim: int, fair: bool) -> str:
    """Matches of the greedy start of each group: pairs in turn, as a recursion over lists of what is left."""
    order = "d2, o_id, p_id" if fair else "o_id, d2, p_id"
    return f"""
WITH RECURSIVE {ctes}, oi AS (
  SELECT *, row_number() OVER (PARTITION BY grp ORDER BY id) AS oi FROM o WHERE grp IN (SELECT grp FROM p)
), pi AS (
  SELECT *, row_number() OVER (PARTITION BY grp ORDER BY id) AS pi FROM p WHERE grp IN (SELECT grp FROM o)
), pair AS (
  SELECT o.grp, o.id AS o_id, p.id AS p_id, oi, pi, {d2_sql(dim)} AS d2 FROM oi o JOIN pi p ON o.grp = p.grp
), ranked AS (
  SELECT *, row_number() OVER (PARTITION BY grp ORDER BY {order}) AS k FROM pair
), walk AS (
  SELECT grp, 0::BIGINT AS k, (SELECT list(w ORDER BY oi) FROM oi x WHERE x.grp = g.grp) AS need,
         (SELECT list(w ORDER BY pi) FROM pi x WHERE x.grp = g.grp) AS room, 0::BIGINT AS amount, 0::BIGINT AS d2
  FROM (SELECT DISTINCT grp FROM oi) g
  UNION ALL
  SELECT w.grp, r.k, list_transform(w.need, lambda v, j: CASE WHEN j = r.oi THEN v - least(w.need[r.oi], w.room[r.pi]) ELSE v END),
         list_transform(w.room, lambda v, j: CASE WHEN j = r.pi THEN v - least(w.need[r.oi], w.room[r.pi]) ELSE v END),
         least(w.need[r.oi], w.room[r.pi]), r.d2
  FROM walk w JOIN ranked r ON r.grp = w.grp AND r.k = w.k + 1
)
SELECT grp, count(*)::BIGINT AS n_matches, max(d2)::BIGINT AS mmd, sum(amount)::BIGINT AS total FROM walk WHERE amount > 0 GROUP BY grp"""
