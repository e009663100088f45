"""Registered queries on sign sketches and their variances, each with its SQL twin."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..operators import exact, sketch
from . import oracle as o
from . import variance as var
from .q_sampling import CITY, SEED, TWO, H, t

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
K = 82
FAM = ["k0", "k1", "y0", "y1"]


def twin(sql):
    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


def atoms(spark):
    return sketch.atoms(spark, K, SEED, FAM)


A = f"a as materialized ({o.drawn(K, SEED, FAM, 'atom')})"


def sk(table: str, cols: dict[str, str], where: str = "true") -> str:
    """atom, value of a table."""
    names = ", ".join(f"{c} s{i}" for i, c in enumerate(cols.values()))
    product = " * ".join(o.sign(f"s{i}", f) for i, f in enumerate(cols))
    return f"(select atom, cast(sum(f * {product}) as bigint) value from (select {names}, count(*) f from {table} where {where} group by all), a group by atom)"


def rng(family: str, values: str) -> str:
    return f"(select atom, cast(sum({o.sign('y', family)}) as bigint) value from (select distinct y from {values}), a group by atom)"


def mean(*parts: str) -> str:
    joined = f"{parts[0]} s0" + "".join(f" join {p} s{i} using (atom)" for i, p in enumerate(parts) if i)
    product = " * ".join(f"cast(s{i}.value as hugeint)" for i in range(len(parts)))
    return f"with {A} select cast(sum({product}) as double) / count(*) estimate from {joined}"


ORDERS, CUSTOMER = sk("orders", {"k0": "o_custkey"}), sk("customer", {"k0": "c_custkey"})
DUAL = sk("customer", {"k0": "c_custkey", "y0": "c_nationkey"})
BOTH = sk("customer", {"k0": "c_custkey", "y0": "c_nationkey", "y1": "cast(floor(c_acctbal / 100.0) as bigint)"})


def orders(spark, d, a):
    return sketch.sign_sketch(t(spark, d, "orders"), {"k0": F.col("o_custkey")}, a)


def customer(spark, d, a):
    return sketch.sign_sketch(t(spark, d, "customer"), {"k0": F.col("c_custkey")}, a)


def dual(spark, d, a):
    return sketch.sign_sketch(t(spark, d, "customer"), {"k0": F.col("c_custkey"), "y0": F.col("c_nationkey")}, a)


@twin(f"with {A} select atom, value from {ORDERS}")
def sketch_orders(spark, d):
    return orders(spark, d, atoms(spark))


@twin(mean(ORDERS, CUSTOMER))
def sketch_join(spark, d):
    a = atoms(spark)
    return sketch.estimate_sketch(orders(spark, d, a), customer(spark, d, a))


@twin(f"with {A}, m as (select atom % 5 g, cast(sum(cast(x.value as hugeint) * y.value) as double) / count(*) mean from {ORDERS} x join {CUSTOMER} y using (atom) group by 1) select quantile_cont(mean, 0.5) estimate from m")
def sketch_join_mom(spark, d):
    a = atoms(spark)
    return sketch.estimate_sketch(orders(spark, d, a), customer(spark, d, a), combine="median_of_means", groups=5)


@twin(f"with {A} select atom, value from {DUAL}")
def sketch_dual(spark, d):
    return dual(spark, d, atoms(spark))


def balances(spark, d, *ranges):
    """The buckets of the customers' balances that are in a union of ranges."""
    own = t(spark, d, "customer").select(sketch.bucket_of(F.col("c_acctbal"), 100.0).alias("y"))
    return own.join(F.broadcast(sketch.range_domain(spark, *ranges)), "y", "left_semi")


def balances_sql(cond: str) -> str:
    return f"(select cast(floor(c_acctbal / 100.0) as bigint) y from customer where {cond})"


@twin(f"with {A} select atom, value from {rng('y1', balances_sql('c_acctbal < 5000 and c_acctbal >= -1000'))}")
def sketch_filter_range(spark, d):
    return sketch.filter_sketch(balances(spark, d, (-10, sketch.bucket_edge(5000, 100) - 1)), "y1", atoms(spark))


@twin(f"with {A} select atom, value from {rng('y1', balances_sql('c_acctbal >= 0 and c_acctbal < 900 or c_acctbal >= 2000 and c_acctbal < 2100'))}")
def sketch_filter_union(spark, d):
    return sketch.filter_sketch(balances(spark, d, (0, 4), (3, 8), (20, 20)), "y1", atoms(spark))


@twin(mean(ORDERS, DUAL, rng("y0", "range(0, 13) r(y)")))
def sketch_join_filtered(spark, d):
    a = atoms(spark)
    return sketch.estimate_sketch(orders(spark, d, a), dual(spark, d, a), sketch.filter_sketch(sketch.range_domain(spark, (0, 12)), "y0", a))


@twin(mean(ORDERS, BOTH, rng("y0", "range(0, 13) r(y)"), rng("y1", "range(-10, 50) r(y)")))
def sketch_join_two_filters(spark, d):
    a = atoms(spark)
    both = sketch.sign_sketch(t(spark, d, "customer"), {"k0": F.col("c_custkey"), "y0": F.col("c_nationkey"), "y1": sketch.bucket_of(F.col("c_acctbal"), 100.0)}, a)
    edge = sketch.bucket_edge(5000, 100)
    return sketch.estimate_sketch(orders(spark, d, a), both, sketch.filter_sketch(sketch.range_domain(spark, (0, 12)), "y0", a), sketch.filter_sketch(sketch.range_domain(spark, (-10, edge - 1)), "y1", a))


LINE, PART = sk("lineitem", {"k0": "l_partkey", "k1": "l_suppkey"}), sk("part", {"k0": "p_partkey"})


def star(spark, d, a, late=False):
    cols = {"k1": F.col("s_suppkey")} | ({"y0": F.col("s_nationkey")} if late else {})
    parts = [
        sketch.sign_sketch(t(spark, d, "lineitem"), {"k0": F.col("l_partkey"), "k1": F.col("l_suppkey")}, a),
        sketch.sign_sketch(t(spark, d, "part"), {"k0": F.col("p_partkey")}, a),
        sketch.sign_sketch(t(spark, d, "supplier"), cols, a),
    ]
    return [*parts, sketch.filter_sketch(sketch.range_domain(spark, (0, 12)), "y0", a)] if late else parts


@twin(mean(LINE, PART, sk("supplier", {"k1": "s_suppkey"})))
def sketch_star3(spark, d):
    return sketch.estimate_sketch(*star(spark, d, atoms(spark)))


@twin(mean(LINE, PART, sk("supplier", {"k1": "s_suppkey", "y0": "s_nationkey"}), rng("y0", "range(0, 13) r(y)")))
def sketch_star3_filtered(spark, d):
    return sketch.estimate_sketch(*star(spark, d, atoms(spark), late=True))


@twin("select cast(greatest(1, floor(1e-9 + 0.01::double * (select count(*) from orders) / 2 + 0.01::double * (select count(*) from customer) / 2)) as bigint) atoms")
def sketch_budget(spark, d):
    sizes = [t(spark, d, n).count() for n in ("orders", "customer")]
    return spark.createDataFrame([(sketch.atoms_for_budget(0.01, sizes),)], "atoms long")


@twin(f"select * from (select 'orders sample' synopsis, count(*) \"rows\", 2 * count(*) \"values\" from orders where {o.kept('o_custkey', H['k0'], 0.2)} union all select 'orders sketch', {K}, {K} union all select 'customer sketch with one filter', {2 * K}, {2 * K})")
def space_report(spark, d):
    """Values kept: join and filter attributes of sampled rows; one counter an atom, and a further set of atoms for
    each filter attribute."""
    from ..operators.correlated import correlated_sample
    from .report import space_report as values

    sample = correlated_sample(t(spark, d, "orders"), TWO, "orders", 0.2, H).agg(F.lit("orders sample").alias("synopsis"), F.count(F.lit(1)).alias("rows"))
    kept = values(sample, 2)
    return kept.unionByName(values(spark.createDataFrame([("orders sketch", K), ("customer sketch with one filter", 2 * K)], "synopsis string, rows long"), 1))


def outer(spark, d):
    f1, f2 = exact.key_frequencies(t(spark, d, "orders"), "o_custkey"), exact.key_frequencies(t(spark, d, "customer"), "c_custkey")
    return var.moments(exact.pair_frequencies(f1, f2, "full"))


_outer = f"(select {o.MOMENTS} from ({o.pairs('full join')}))"
for _name, _expr, _sql in (
    ("var_sketch", lambda: var.var_sketch(K), f"(a * b + j * j - 2 * c) / {K}"),
    ("var_sketch_printed", lambda: var.var_sketch(K, "as_printed"), f"(a * b + j * j - 1 * c) / {K}"),
    ("bound_sketch", lambda: var.bound_sketch(K), f"2 * a * b / {K}"),
):
    QUERIES[_name] = lambda spark, d, e=_expr: outer(spark, d).select(F.round(e(), 3).alias("variance"))
    ORACLES[_name] = f"select round({_sql}, 3) variance from {_outer}"


def sides(spark, d):
    fact = exact.joint_frequencies(t(spark, d, "orders"), "o_custkey", F.lit(0).cast("long"))
    dim = exact.joint_frequencies(t(spark, d, "customer"), "c_custkey", F.col("c_nationkey").cast("long"))
    return fact, dim, sketch.range_domain(spark, (0, 12))


_x = "x as (select c_custkey v, c_nationkey y, count(*) x from customer group by 1, 2)"
_f = "f as (select o_custkey v, count(*) f from orders group by 1)"
_tr = f"""with {_x}, {_f}, c as (select v, sum(x) c from x where y < 13 group by 1),
tr as (select (select cast(sum(f * f) as double) from f) t1, (select cast(13 * (select sum(x * x) from x) + 2 * (select sum(c * c) from c) - 2 * (select sum(x * x) from x where y < 13) as double)) t2,
 (select cast(13 * sum(g * g) as double) from (select y, sum(f * x) g from f join x using (v) group by y)) gx, (select cast(2 * g * g as double) from (select sum(f * c) g from f join c using (v))) gc,
 (select cast(2 * sum(g * g) as double) from (select y, sum(f * x) g from f join x using (v) where y < 13 group by y)) gy,
 (select cast(sum(f * f * m) as double) from f join (select v, 13 * sum(x * x) + 2 * pow(coalesce(any_value(c), 0), 2) - 2 * coalesce(sum(x * x) filter (y < 13), 0) m from x left join c using (v) group by v) using (v)) dd,
 (select cast(sum(f * c) as double) from f join c using (v)) j)"""


@twin(f"{_tr} select round((t1 * t2 + 2 * (gx + gc - gy) - 2 * dd - j * j) / {K}, 3) variance from tr")
def var_sketch_filtered(spark, d):
    fact, dim, late = sides(spark, d)
    size = exact.join_size(TWO, {n: t(spark, d, n) for n in TWO.tables}, {"customer": CITY})
    return var.var_sketch_filtered(var.sketch_parts(fact, None), var.sketch_parts(dim, late), size, K).select(F.round("variance", 3).alias("variance"))


@twin(f"{_tr} select round((3 * t1 * t2 - j * j) / {K}, 3) bound from tr")
def bound_sketch_filtered(spark, d):
    fact, dim, late = sides(spark, d)
    size = exact.join_size(TWO, {n: t(spark, d, n) for n in TWO.tables}, {"customer": CITY})
    return var.var_sketch_filtered(var.sketch_parts(fact, None), var.sketch_parts(dim, late), size, K).select(F.round("safe_bound", 3).alias("bound"))


_printed = f"with {_x}, {_f} select (select cast(sum(f * f) as double) from f) s1, 13.0::double * (select cast(sum(x * x) as double) from x) + (select cast(sum(c * c) as double) from (select sum(x) c from x where y < 13 group by v)) s2"


@twin(f"select round(2 * s1 * s2 / {K}, 3) bound from ({_printed})")
def bound_filtered_printed(spark, d):
    fact, dim, late = sides(spark, d)
    return var.bound_filtered_printed((fact, None), (dim, late), K).select(F.round("bound", 3).alias("bound"))


@twin(f"select round(s2 / (select cast(sum(n * n) as double) from (select count(*) n from customer group by c_custkey)), 6) factor from ({_printed})")
def sketch_filter_factor(spark, d):
    """How much a filter multiplies the bound: what stands for the squared frequencies of the filtered table over them."""
    _, dim, late = sides(spark, d)
    both = var.printed_side(dim, late, "s").crossJoin(F.broadcast(var.printed_side(dim, None, "plain")))
    return both.select(F.round(F.col("s") / F.col("plain"), 6).alias("factor"))
