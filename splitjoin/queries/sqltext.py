"""SQL text of the fixtures, for the oracles."""

from __future__ import annotations

from ..functions.hashing import MULTIPLIERS as M
from ..functions.hashing import P


def mix(k: str, seed: int) -> str:
    a, b, c = (M[(seed + i) % 12] for i in (0, 5, 3))
    h1 = f"((({k}) % {P}) * {a} + {(seed + 1) * 7919}) % {P}"
    h2 = f"((({h1}) * ({h1})) % {P} + ((({k}) % {P}) * {b}) % {P}) % {P}"
    return f"((({h2}) * {c} + {(seed + 1) * 104729}) % {P})"


def skewed(k: str, n: str, factor: int = 75) -> str:
    total = " + ".join(f"({mix(k, i)} % 1000000)" for i in range(12))
    return f"({n} // 2 + CAST(floor(CAST((({total}) - 6000000) * {n} * {factor} AS DOUBLE) / 1e10) AS BIGINT))"


def fixtures(with_skew: bool = False) -> str:
    """CTEs o (orders with n), a (the wide relation) and b (its inner)."""
    skew = f", {skewed('o_orderkey', 'n')} AS nk, {skewed('o_orderkey', 'n', 7)} AS nk_tight" if with_skew else ""
    return f"""o AS (SELECT o_orderkey, (SELECT count(*) FROM orders) AS n FROM orders),
a AS (SELECT o_orderkey AS key_a, row_number() OVER (ORDER BY {mix('o_orderkey', 5)}, o_orderkey) - 1 AS key_b, n,
  o_orderkey % 2 AS two, o_orderkey % 4 AS four, o_orderkey % 10 AS ten, o_orderkey % 20 AS twenty, o_orderkey % 100 AS pct1,
  o_orderkey % 10 AS pct10, o_orderkey % 5 AS pct20, o_orderkey % 2 AS pct50{skew} FROM o),
b AS (SELECT * FROM (SELECT *, row_number() OVER (ORDER BY {mix('key_a', 3)}, key_a) AS nth FROM a) WHERE nth * 10 <= n)"""


def with_fixtures(body: str, with_skew: bool = False) -> str:
    return f"WITH {fixtures(with_skew)}\n{body}"


#: The same join as any method gives it.
JOIN = "SELECT s.{s} AS k, s.key_a AS s_a, s.key_b AS s_b, s.ten, r.key_a AS r_a, r.key_b AS r_b FROM a s JOIN b r ON s.{s} = r.{r}"


def join_sql(s: str = "key_a", r: str = "key_a") -> str:
    return with_fixtures(JOIN.format(s=s, r=r), "nk" in s + r)


def values(rows: list[tuple], names: list[str]) -> str:
    """A literal table."""

    def lit(x):
        return "NULL" if x is None else f"'{x}'" if isinstance(x, str) else str(x).lower() if isinstance(x, bool) else f"{x}::DOUBLE" if isinstance(x, float) else f"{x}::BIGINT"

    return f"SELECT * FROM (VALUES {', '.join('(' + ', '.join(map(lit, r)) + ')' for r in rows)}) AS t({', '.join(names)})"
