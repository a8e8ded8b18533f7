"""SQL that says the same as the queries: sums of products over the tables, then Cholesky unrolled into expressions."""

from __future__ import annotations

LINE5 = {"x0": "1.0::double", "x1": "l_quantity / 50", "x2": "10 * l_discount", "x3": "10 * l_tax", "x4": "l_extendedprice / 1e5"}
ORDERS10 = {
    "x0": "1.0::double", "x1": "o_totalprice / 1e5", "x2": "date_diff('day', date '1995-01-01', o_orderdate::date) / 1e3",
    **{f"s{i}": f"case when o_orderstatus = '{v}' then 1.0::double else 0 end" for i, v in enumerate("OP")},
    **{f"p{i}": f"case when o_orderpriority = '{v}' then 1.0::double else 0 end" for i, v in enumerate(["2-HIGH", "3-MEDIUM", "4-NOT SPECIFIED", "5-LOW"])},
}
STAR = {"x0": "1.0::double", "x1": "l_quantity / 50", "x2": "o_totalprice / 1e6", "x3": "p_size / 50.0", "x4": "s_acctbal / 1e4", "x5": "case when r_regionkey = 0 then 1.0::double else 0 end"}
STAR_FROM = "lineitem join orders on l_orderkey = o_orderkey join part on l_partkey = p_partkey join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey"


def chain(terms: dict[str, str], source: str, keys: list[str] | None = None, ridge: dict[int, float] | None = None) -> str:
    """A ``with`` list that ends in ``f``, with columns ``r_i_j`` (and the keys and ``n``)."""
    names, keys = list(terms), keys or []
    n = len(names)
    k = "".join(f"{x}, " for x in keys)
    grouped = f" group by {', '.join(keys)}" if keys else ""
    xs = ", ".join(f"({e})::double as {c}" for c, e in terms.items())
    sums = ", ".join(f"sum({names[i]} * {names[j]})" + (f" + {ridge[i]!r}" if ridge and i == j and i in ridge else "") + f" as g_{i}_{j}" for i in range(n) for j in range(i, n))
    steps = [f"a as (select {k}{xs} from {source})", f"c0 as (select {k}count(*) as n, {sums} from a{grouped})"]
    for i in range(n):
        less = "".join(f" - r_{p}_{i} * r_{p}_{i}" for p in range(i))
        steps.append(f"d{i} as (select *, sqrt(greatest(g_{i}_{i}{less}, 0)) as r_{i}_{i} from c{i})")
        cells = "".join(f", (g_{i}_{j}" + "".join(f" - r_{p}_{i} * r_{p}_{j}" for p in range(i)) + f") / r_{i}_{i} as r_{i}_{j}" for j in range(i + 1, n))
        steps.append(f"c{i + 1} as (select *{cells} from d{i})")
    return "with " + ",\n".join([*steps, f"f as (select * from c{n})"])


def scaled(x: str, by: str = "1e4") -> str:
    return f"cast(round(({x}) * {by}) as bigint)"


def factor(terms: dict[str, str], source: str) -> str:
    n = len(terms)
    cells = "\nunion all ".join(f"select {i} as i, {j} as j, {scaled(f'r_{i}_{j}')} as v from f" for i in range(n) for j in range(i, n))
    return f"{chain(terms, source)}\n{cells}"


def coefficients(n: int) -> dict[int, str]:
    """Back substitution as column definitions ``b_i`` of nested selects."""
    return {i: f"(r_{i}_{n}" + "".join(f" - r_{i}_{j} * b_{j}" for j in range(i + 1, n)) + f") / r_{i}_{i}" for i in range(n)}


def solved(terms: dict[str, str], source: str, keys: list[str] | None = None, ridge: dict[int, float] | None = None) -> str:
    """As ``chain``, ending in ``s`` with ``b_0..`` for the last term on the others."""
    n = len(terms) - 1
    out, last = chain(terms, source, keys, ridge), "f"
    for i, e in sorted(coefficients(n).items(), reverse=True):
        out += f",\ns{i} as (select *, {e} as b_{i} from {last})"
        last = f"s{i}"
    return out + f",\ns as (select * from {last})"


def least_squares(terms: dict[str, str], rhs: str, source: str, ridge: float = 0.0) -> str:
    names = [t for t in terms if t != rhs]
    ordered = {t: terms[t] for t in [*names, rhs]}
    head = solved(ordered, source, ridge={i: ridge for i in range(len(names))} if ridge else None)
    return head + "\n" + "\nunion all ".join(f"select '{t}' as term, '{rhs}' as rhs, {scaled(f'b_{i}', '1e6')} as v from s" for i, t in enumerate(names))


def gram_of(array: str, table: str, n: int) -> str:
    return f"""with e as (select {array}::double[] as x from {table}), g as (select i, j from generate_series(1, {n}) a(i), generate_series(1, {n}) b(j) where i <= j)
    select cast(i - 1 as integer) as i, cast(j - 1 as integer) as j, {scaled('sum(x[i] * x[j])')} as v from e, g group by i, j"""


def counts_by_formula(mt: int, nt: int, p: int, variant: str) -> str:
    """Closed forms per panel, added up."""
    loc = -(-mt // p)
    d = f"(cast(ceil({mt} / {loc}.0) as bigint) - k // {loc})"
    panel = {"F": f"{mt} - k", "S": "0", "M": f"{mt} - k - 1"} if variant == "full" else {"F": d, "S": f"{mt} - k - {d}", "M": f"{d} - 1"}
    cells = [f"select '{kind}' as kind, k, {e} as n from ks" for kind, e in panel.items()]
    cells += [f"select '{kind}U' as kind, k, ({e}) * ({nt} - 1 - k) as n from ks" for kind, e in panel.items()]
    return f"with ks as (select range as k from range({min(mt, nt)})), t as ({' union all '.join(cells)}) select kind, cast(sum(n) as bigint) as n from t group by kind having sum(n) > 0"
