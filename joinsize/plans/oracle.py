"""Pieces of DuckDB SQL from which the twins of the registered queries are put together."""

from __future__ import annotations

from ..functions.hashing import PRIME, PolyHash, threshold


def number(x: float) -> str:
    """A double literal that no engine takes for a decimal."""
    return f"{x:.17e}"


def bucket(col: str, h: PolyHash | str) -> str:
    """Bucket of a column; h is a hash, or the name of a family whose coefficients are columns."""
    terms = [f"{h}_{i}" for i in range(4)] if isinstance(h, str) else [h.a3, h.a2, h.a1, h.a0]
    v = f"(((cast({col} as bigint) % {PRIME}) + {PRIME}) % {PRIME})"
    out = f"cast({terms[0]} as bigint)"
    for t in terms[1:]:
        out = f"(({out} * {v} + {t}) % {PRIME})"
    return out


def sign(col: str, h: PolyHash | str) -> str:
    return f"(1 - 2 * ({bucket(col, h)} % 2))"


def below(p: float) -> int:
    return threshold(p, PRIME)


def kept(col: str, h: PolyHash | str, p: float) -> str:
    return f"{bucket(col, h)} < {below(p)}"


def drawn(n: int, seed: int, families, name: str = "trial") -> str:
    coefficient = lambda f, i: f"cast(('0x' || substr(md5('{seed}:{f}:' || t || ':{i}'), 1, 8)) as bigint) % {PRIME} {f}_{i}"
    return f"select t {name}, {', '.join(coefficient(f, i) for f in families for i in range(4))} from range({n}) r(t)"


def budget(p: float, sizes: list[str]) -> str:
    """Atoms a table: p times the mean number of rows."""
    return f"greatest(1, cast(floor({number(p)} * ({' + '.join(sizes)}) / {len(sizes)} + 1e-9) as bigint))"


def sketch_trials(sides: list[tuple[str, dict[str, str]]], ps: list[float], sizes: list[str], n: int, seed: int, bits: int = 30) -> str:
    """p, k, trial, n: sides are relations with x and signed values; sizes are queries of the tables' numbers of rows."""
    families = sorted({f for _, v in sides for f in v})
    coefficient = lambda f, i: f"cast(('0x' || substr(md5('{seed}:{f}:' || t || ':{i}'), 1, 8)) as bigint) % {PRIME} {f}_{i}"
    ks = ", ".join(f"{budget(p, [f'c{i}' for i in range(len(sizes))])} k{j}" for j, p in enumerate(ps))
    out = [f"ks as materialized (select *, (k{max(range(len(ps)), key=lambda j: ps[j])} + {bits - 1}) // {bits} words from (select {ks} from (select {', '.join(f'({q}) c{i}' for i, q in enumerate(sizes))})))"]
    out.append(f"r as materialized (select t word, {', '.join(coefficient(f, i) for f in families for i in range(4))} from (select unnest(range({n} * words)) t from ks))")
    for i, (rel, values) in enumerate(sides):
        h = ""
        for f, c in values.items():
            h = f"xor({h}, {bucket(c, f)})" if h else bucket(c, f)
        sums = ", ".join(f"cast(sum(x) - 2 * sum(x * ((h >> {j}) & 1)) as bigint)" for j in range(bits))
        out.append(f"a{i} as materialized (select word, [{sums}] s from (select word, x, {h} h from {rel}, r) group by word)")
    product = " * ".join(["cast(a0.s[j + 1] as hugeint)", *[f"a{i}.s[j + 1]" for i in range(1, len(sides))]])
    joins = " ".join(f"join a{i} using (word)" for i in range(1, len(sides)))
    out.append(f"e as (select word // words trial, word % words * {bits} + j atom, k0{''.join(f', k{i}' for i in range(1, len(ps)))}, product from (select word, j, {product} product from a0 {joins}, range({bits}) b(j)), ks)")
    cells = " union all ".join(f"select {number(p)} p, cast(k{i} as double) k, trial, sum(product) n from e where atom < k{i} group by k{i}, trial" for i, p in enumerate(ps))
    return f"(with {', '.join(out)} {cells})"


def thresholds(freqs: str, ps: list[float], name: str) -> str:
    """One row of thresholds whose expected samples have p times all rows; freqs has f."""
    bars = f"select f, sum(f * f * n) over (order by f) partial, sum(f * n) over () - sum(f * n) over (order by f) above, sum(f * n) over () total, lead(f) over (order by f) next_f from (select f, count(*) n from {freqs} group by f)"
    k = lambda p: f"partial / ({number(p)} * total - above)"
    cols = ", ".join(f"greatest(1, cast(round(coalesce(min({k(p)}) filter ({number(p)} * total > above and {k(p)} >= f and (next_f is null or {k(p)} <= next_f)), 1)) as bigint)) {name}_{j}" for j, p in enumerate(ps))
    return f"(select {cols} from ({bars}))"


def freq(table: str, key: str, cond: str = "true", name: str = "f") -> str:
    return f"select {key} v, count(*) {name}, count(*) filter ({cond}) {name}_c from {table} where {key} is not null group by 1"


def spread(factor: str, keys: str = "", relation: str = "t") -> str:
    """trials, mean, sd over a relation with n."""
    k = f"{keys}, " if keys else ""
    group = f" group by {keys}" if keys else ""
    return f"select {k}trials, (s1 / trials) / {factor} mean, sqrt(greatest(0.0, s2 / trials - (s1 / trials) * (s1 / trials))) / {factor} sd from (select {k}count(*) trials, cast(sum(cast(n as hugeint)) as double) s1, cast(sum(cast(n as hugeint) * n) as double) s2 from {relation}{group})"


MOMENTS = """cast(coalesce(sum(f1 * f2), 0) as double) j, cast(coalesce(sum(f1 * f1), 0) as double) a, cast(coalesce(sum(f2 * f2), 0) as double) b,
 cast(coalesce(sum(cast(f1 * f1 as hugeint) * f2 * f2), 0) as double) c, cast(coalesce(sum(f1 * f1 * f2), 0) as double) d, cast(coalesce(sum(f1 * f2 * f2), 0) as double) e,
 cast(coalesce(sum(f1), 0) as double) n1, cast(coalesce(sum(f2), 0) as double) n2"""


def pairs(how: str = "join", left: str = "orders", k1: str = "o_custkey", right: str = "customer", k2: str = "c_custkey", c1: str = "true", c2: str = "true") -> str:
    return f"""select coalesce(x.v, y.v) v, coalesce(x.f, 0) f1, coalesce(x.f_c, 0) f1_c, coalesce(y.f, 0) f2, coalesce(y.f_c, 0) f2_c
 from ({freq(left, k1, c1)}) x {how} ({freq(right, k2, c2)}) y on x.v = y.v"""
