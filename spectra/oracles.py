"""SQL oracles of whole tables: the length, and its two factors, are found by the SQL itself.

A transform by definition takes n * n products; split over two factors it takes n * (n1 + n2), which SQL can do on whole
tables. Points beyond the last are zeros and need no rows in the sums.
"""

from __future__ import annotations

EVENTS = "select 0::bigint as series_id, event_id::bigint as t, value::double as re, 0.0::double as im from events"
LINES = """select 0::bigint as series_id, (row_number() over (order by l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) - 1)::bigint as t,
  l_quantity::double as re, round(l_discount * 100)::double as im from lineitem"""
ORDERS = "select 0::bigint as series_id, o_orderkey::bigint as t, o_custkey::double as re, 0.0::double as im from orders"
USERS = "select user_id::bigint as series_id, (row_number() over (partition by user_id order by event_id) - 1)::bigint as t, value::double as re, 0.0::double as im from events"
PARTS = "select (row_number() over (order by l_orderkey, l_linenumber, l_partkey, l_suppkey, l_quantity, l_extendedprice) - 1)::bigint as t, l_partkey::double as re from lineitem"

#: Length of the transform, from the number of points ``have``.
LENGTHS = {
    "any_length": "have",
    "power_of_two": "(select min(v) from (select 1::bigint << k as v from range(0, 40) r(k)) where v >= have)",
    "power_of_four": "(select min(v) from (select 1::bigint << 2 * k as v from range(0, 20) r(k)) where v >= have)",
    "twice_power_of_four": "(select min(v) from (select 2::bigint << 2 * k as v from range(0, 20) r(k)) where v >= have)",
    # primes up to 4 million
    "prime": "(select min(have + i) from range(0, 400) r(i) where not exists (select 1 from range(2, 2000) q(d) where d < have + i and (have + i) % d = 0))",
}


def _sums(of: str, key: str, n, sign: int) -> str:
    a = f"{sign} * 2 * pi() * (({key}) % {n}) / {n}"
    return f"sum({of}.re * cos({a}) - {of}.im * sin({a})) as re, sum({of}.re * sin({a}) + {of}.im * cos({a})) as im"


def sizes(source: str, length: str = "any_length") -> str:
    """CTEs ``size`` and ``p`` (have, n, n1, n2), n1 the smallest divisor of n that is not below its root."""
    return f"""size as (select have, ({LENGTHS[length]})::bigint as n from (select count(*) as have from ({source}))),
p as (select have, n, min(d)::bigint as n1, (n // min(d))::bigint as n2 from (select have, n, unnest(range(1, n + 1)) as d from size) where n % d = 0 and d * d >= n group by have, n)"""


def transform(source: str, length: str = "any_length", sign: int = -1, name: str = "f", first: bool = True) -> str:
    """CTEs up to ``name`` (series_id, idx, n, re, im), the transform of all points of the source."""
    a = f"{sign} * 2 * pi() * ((j * c) % n) / n"
    x, y, z, p = (f"{v}_{name}" for v in "xyzp")
    return f"""{"with " if first else ""}{sizes(source, length).replace("size as", f"size_{name} as").replace("p as (select", f"{p} as (select").replace("from size)", f"from size_{name})")},
{x} as (select series_id, t % n1 as j, t // n1 as k, re, im, n, n1, n2 from ({source}), {p}),
{y} as (select series_id, j, c, n, n1, n2, {_sums(x, "k * c", "n2", sign)} from {x}, (select unnest(range(0, n2)) as c from {p}) r group by series_id, j, c, n, n1, n2),
{z} as (select series_id, j, c, n, n1, n2, re * cos({a}) - im * sin({a}) as re, re * sin({a}) + im * cos({a}) as im from {y}),
{name} as (select series_id, c + n2 * dd as idx, n, {_sums(z, "j * dd", "n1", sign)} from {z}, (select unnest(range(0, n1)) as dd from {p}) r group by series_id, c, dd, n, n1, n2)
"""


def rounded(column: str, d: int, by: str = "") -> str:
    return f"round({column}{by}, {d}) + 0.0 as {column}"


def whole(source: str, d: int, length: str = "any_length", sign: int = -1, scale: bool = False, columns: str | None = None, where: str = "true") -> str:
    by = " / n" if scale else ""
    return f"{transform(source, length, sign)} select {columns or f'series_id, idx, {rounded("re", d, by)}, {rounded("im", d, by)}'} from f where {where}"


def by_definition(source: str, d: int, length: str = "any_length", sign: int = -1) -> str:
    """Not split: every point with every bin."""
    return f"""with {sizes(source, length)}, x as (select series_id, t, re, im, n from ({source}), p),
f as (select series_id, u as idx, {_sums("x", "t * u", "n", sign)} from x, (select unnest(range(0, n)) as u from p) r group by series_id, u)
select series_id, idx, {rounded("re", d)}, {rounded("im", d)} from f"""


def naive(source: str, n: int, d: int, columns: str) -> str:
    """Short series of a fixed length, which is the table's: by definition."""
    return f"""with x as (select * from ({source})), f as (select series_id, u, {_sums("x", "t * u", n, -1)} from x, range(0, {n}) r(u) group by series_id, u) select {columns} from f"""


def transposed(length: str) -> str:
    """All part keys as a matrix stored by columns, square or twice as tall as wide, transposed; zeros at the end."""
    return f"""with x as ({PARTS}), size as (select have, ({LENGTHS[length]})::bigint as n from (select count(*) as have from x)),
p as (select n, (n // side)::bigint as n1, side as n2 from (select n, sqrt({"n / 2" if length.startswith("twice") else "n"})::bigint as side from size))
select (r.t // n1 + n2 * (r.t % n1))::bigint as idx, coalesce(re, 0.0)::double as re from (select unnest(range(0, n)) as t, n1, n2 from p) r left join x on x.t = r.t"""
