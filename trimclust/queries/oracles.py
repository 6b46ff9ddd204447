"""SQL of iterated methods: recursive queries whose state is a list, over a matrix of distances in one row."""

from __future__ import annotations

from ..functions.draw import unit_sql
from .common import LARGE, SMALL, Z, sqd

_AT = "range(1, n + 1)"


def matrix_sql(points: str) -> str:
    """CTEs x and q (ids, n, d): positions count from 1 in the order of ids."""
    return f"""x AS MATERIALIZED ({points}), _m AS (SELECT list(p ORDER BY p) AS ids, list(f ORDER BY p) AS fs, count(*) AS n FROM x),
q AS MATERIALIZED (SELECT ids, n, list_transform(fs, lambda a: list_transform(fs, lambda b: CAST({sqd('a', 'b')} AS DOUBLE))) AS d FROM _m)"""


def _near(centres: str = "c") -> str:
    return f"list_transform({_AT}, lambda i: list_min(list_transform({centres}, lambda o: d[i][o])))"


def seeds_sql(count: int, seed: int = 0, points: str = LARGE) -> str:
    """CTEs up to s (pos, c, phi): positions chosen after each draw, and the potential before it."""
    race = f"list_sort(list_transform(list_filter({_AT}, lambda i: near[i] > 0), lambda i: {{'k': -ln({unit_sql('ids[i]', 'pos + 1', str(seed))}) / near[i], 'i': i}}))[1].i"
    return f"""RECURSIVE {matrix_sql(points)}, s AS (
  SELECT 0 AS pos, [CAST(1 AS BIGINT)] AS c, CAST(NULL AS DOUBLE) AS phi
  UNION ALL SELECT pos + 1, list_append(c, CAST({race} AS BIGINT)), list_sum(near)
  FROM (SELECT pos, c, ids, n, {_near()} AS near FROM s, q WHERE pos < {count - 1}))"""


def farthest_sql(count: int, points: str = LARGE) -> str:
    """CTEs up to s (pos, c): positions chosen by the greatest distance to those before."""
    best = f"list_sort(list_transform({_AT}, lambda i: {{'k': -near[i], 'i': i}}))[1].i"
    return f"""RECURSIVE {matrix_sql(points)}, s AS (
  SELECT 0 AS pos, [CAST(1 AS BIGINT)] AS c
  UNION ALL SELECT pos + 1, list_append(c, CAST({best} AS BIGINT)) FROM (SELECT pos, c, n, {_near()} AS near FROM s, q WHERE pos < {count - 1}))"""


def chosen(count: int) -> str:
    """Rows (pos, point_id) of the last state."""
    return f"SELECT CAST(pos AS INTEGER) AS pos, ids[c[pos + 1]] AS point_id FROM (SELECT unnest(range(0, {count})) AS pos, c FROM s WHERE s.pos = {count - 1}), q"


def _gone(e: str, overall: bool, z: int) -> tuple[str, str]:
    """Positions that a discard test takes under the distances ``e``, and the cost that remains."""
    pool = _AT if overall else f"list_filter({_AT}, lambda i: g[i] = 0)"
    order = f"list_sort(list_transform({pool}, lambda i: {{'a': -{e}[i], 'i': i}}))"
    left = f"list_filter({order}[{z + 1}:], lambda r: g[r.i] = 0)" if overall else f"{order}[{z + 1}:]"
    return f"list_transform({order}[1:{z}], lambda r: r.i)", f"coalesce(-list_sum(list_transform({left}, lambda r: r.a)), 0)"


def _parts(scope: str, k: int, z: int) -> dict[str, str]:
    """SQL of the tests of a round, over columns c, g, n, d, near (distances) and rest (distances without each centre)."""
    swapped = f"list_transform({_AT}, lambda i: least(d[i][u], rest[j][i]))"
    pairs = lambda pool, value: f"list_sort(flatten(list_transform(list_filter({_AT}, lambda u: NOT list_contains(c, u){pool}), lambda u: list_transform(range(1, {k + 1}), lambda j: {{'cost': {value}, 'u': u, 'v': c[j], 'j': j}}))))[1]"
    plain = f"coalesce(list_sum(list_transform({_AT}, lambda i: (1 - g[i]) * least(d[i][u], rest[j][i]))), 0)"
    tested = _gone(f"({swapped})", scope != "fresh", z)[1]
    stay = _gone("near", scope == "overall", z)
    moved = _gone("after", scope != "fresh", z)
    return {"plain": pairs(" AND g[u] = 0", plain), "swap": pairs("", tested), "stay": stay[1], "stay_gone": stay[0], "moved_gone": moved[0]}


_REST = f"list_transform(c, lambda e: list_transform({_AT}, lambda i: list_min(list_transform(list_filter(c, lambda o: o <> e), lambda o: d[i][o]))))"


def _search(scope: str, start: tuple, rounds: int, z: int, eps: float, points: str) -> str:
    """CTEs up to s, the whole discarding search: a row of state for each step says which loop it is in, the
    centres, flags of what is gone and the cost. Every swap is evaluated by its definition, from the distances
    to the changed set."""
    need = f"{1 - eps / len(start)!r}::DOUBLE"
    part = _parts(scope, len(start), z)
    flags = lambda taken: f"list_transform({_AT}, lambda i: CASE WHEN g[i] = 1 OR list_contains({taken}, i) THEN 1 ELSE 0 END)"
    return f"""WITH RECURSIVE {matrix_sql(points)}, s AS (
  SELECT 0 AS step, 'start' AS phase, CAST(-1 AS BIGINT) AS u, CAST(-1 AS BIGINT) AS v, c, {flags('far')} AS g,
         (SELECT coalesce(list_sum(list_transform({_AT}, lambda i: CASE WHEN list_contains(far, i) THEN 0 ELSE near[i] END)), 0)) AS cost,
         CAST('inf' AS DOUBLE) AS outer_before, CAST('inf' AS DOUBLE) AS inner_before, 0 AS rounds, 'outer' AS mode
  FROM (SELECT *, {_gone('near', True, z)[0]} AS far FROM (SELECT *, list_transform({_AT}, lambda i: 0) AS g, {_near()} AS near FROM (SELECT *, list_transform({list(start)}, lambda i: CAST(list_position(ids, i) AS BIGINT)) AS c FROM q)))
  UNION ALL
  SELECT step + 1,
    CASE WHEN swaps THEN 'swap' WHEN gains AND stay <= swap.cost THEN 'discard' WHEN gains THEN 'swap+discard' ELSE '' END,
    CASE WHEN swaps THEN ids[best.u] WHEN gains AND stay > swap.cost THEN ids[swap.u] ELSE -1 END,
    CASE WHEN swaps THEN ids[best.v] WHEN gains AND stay > swap.cost THEN ids[swap.v] ELSE -1 END,
    next,
    CASE WHEN NOT gains THEN g WHEN stay <= swap.cost THEN {flags(part['stay_gone'])} ELSE {flags(part['moved_gone'])} END,
    CASE WHEN swaps THEN best.cost WHEN gains THEN least(stay, swap.cost) ELSE cost END,
    CASE WHEN mode = 'outer' AND goes THEN cost ELSE outer_before END,
    CASE WHEN mode = 'outer' THEN CAST('inf' AS DOUBLE) WHEN tries THEN cost ELSE inner_before END,
    rounds + CASE WHEN mode = 'outer' THEN 1 ELSE 0 END,
    CASE WHEN mode = 'outer' THEN CASE WHEN goes THEN 'plain' ELSE 'end' END WHEN mode = 'plain' THEN CASE WHEN tries THEN 'plain' ELSE 'test' END ELSE 'outer' END
  FROM (
    SELECT *, {_near('next')} AS after FROM (
      SELECT *, CASE WHEN swaps THEN list_transform(c, lambda o: CASE WHEN o = best.v THEN best.u ELSE o END) WHEN gains AND stay > swap.cost THEN list_transform(c, lambda o: CASE WHEN o = swap.v THEN swap.u ELSE o END) ELSE c END AS next FROM (
        SELECT *, tries AND best.cost < cost AS swaps, mode = 'test' AND cost > 0 AND least(stay, swap.cost) < cost * {need} AS gains FROM (
          SELECT *, CASE WHEN tries THEN {part['plain']} END AS best, CASE WHEN mode = 'test' THEN {part['swap']} END AS swap, {part['stay']} AS stay FROM (
            SELECT *, mode = 'outer' AND outer_before * {need} > cost AND rounds < {rounds} AS goes, mode = 'plain' AND inner_before * {need} > cost AS tries, {_near()} AS near,
              {_REST} AS rest
            FROM s, q WHERE mode <> 'end'))))))"""


def search_sql(scope: str, start: tuple, rounds: int, z: int = Z, eps: float = 1e-4, points: str = SMALL) -> str:
    """The trace of the search."""
    return f"""{_search(scope, start, rounds, z, eps, points)}
SELECT CAST(row_number() OVER (ORDER BY step) - 1 AS INTEGER) AS step, phase, u, v, cost, CAST(list_sum(g) AS DOUBLE) AS discarded FROM s WHERE phase <> ''"""


def slack_sql(scope: str, start: tuple, rounds: int, z: int = Z, eps: float = 1e-4, points: str = SMALL) -> str:
    """Cost at the end of the search, and how far the discard alone and the best swap are from gaining enough."""
    need, part = f"{1 - eps / len(start)!r}::DOUBLE", _parts(scope, len(start), z)
    return f"""{_search(scope, start, rounds, z, eps, points)}
SELECT cost, stay - cost * {need} AS discard_slack, swap.cost - cost * {need} AS swap_slack FROM (
  SELECT cost, {part['stay']} AS stay, {part['swap']} AS swap FROM (SELECT c, g, cost, n, d, {_near()} AS near, {_REST} AS rest FROM s, q WHERE mode = 'end'))"""
