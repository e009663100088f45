"""Registered queries on hashes, samples, frequent values and join graphs, each with its SQL twin."""

from __future__ import annotations

import uuid
from functools import reduce

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, AffineHash, RangeSummableSigns, SeededHash, SignFamily, draw_hash, draw_hashes, fold_key, included
from ..operators import bernoulli, correlated, exact, heavy, threshold
from ..streaming.streams import shared_folder
from . import oracle as o
from . import variance as var
from .advice import recommend
from .graph import JoinGraph, class_probabilities, inclusion_probability, plan_probabilities, probability_from_size, sampling_waste
from .workloads import plant_hot_key

SEED = 7
H = draw_hashes(SEED, ["k0", "k1", "k2", "k3"])
ROW = draw_hashes(SEED, ["row_orders", "row_customer", "row_lineitem", "row_part", "row_supplier"])
TWO = JoinGraph.of("orders.o_custkey = customer.c_custkey")
STAR = JoinGraph.of("lineitem.l_partkey = part.p_partkey", "lineitem.l_suppkey = supplier.s_suppkey")
CHAIN = JoinGraph.of("customer.c_custkey = orders.o_custkey", "orders.o_orderkey = lineitem.l_orderkey")
STAR4 = JoinGraph.of("lineitem.l_partkey = part.p_partkey", "lineitem.l_suppkey = supplier.s_suppkey", "supplier.s_nationkey = nation.n_nationkey")
CYCLE = JoinGraph.of("customer.c_custkey = orders.o_custkey", "orders.o_orderkey = lineitem.l_orderkey", "lineitem.l_suppkey = supplier.s_suppkey", "supplier.s_nationkey = customer.c_nationkey")
SELF = JoinGraph.of("left.o_custkey = right.o_custkey")
CITY = "c_nationkey < 13"
AFFINE = AffineHash(1103515245, 12345)
SIGNS = RangeSummableSigns(0b1101000, 1)
QUERIES: dict = {}
ORACLES: dict[str, str] = {}


def twin(sql: str | None):
    """Register a query under its name, with its SQL twin if there is one."""

    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


def t(spark: SparkSession, d: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{d}/{name}.parquet")


def tables(spark: SparkSession, d: str, graph: JoinGraph) -> dict[str, DataFrame]:
    return {n: t(spark, d, n) for n in graph.tables}


def samples(spark: SparkSession, d: str, graph: JoinGraph, p: dict[str, float]) -> dict[str, DataFrame]:
    return {n: correlated.correlated_sample(df, graph, n, p[n], H) for n, df in tables(spark, d, graph).items()}


def sample_sql(graph: JoinGraph, table: str, p: dict[str, float], source: str | None = None, hashes=H) -> str:
    cols = graph.columns(table)
    tests = [o.kept(c[0], hashes[k], p[table] ** (1 / len(cols))) for k, c in cols.items() if p[table] < 1]
    return f"(select * from {source or table} where {' and '.join([*tests, *[f'{c[0]} is not null' for c in cols.values()]])})"


def join_sql(graph: JoinGraph, relations: dict[str, str], where: str = "true", what: str = "count(*)") -> str:
    on = " and ".join(f"{a} = {b}" for a, b in graph.edges)
    return f"select {what} n from {', '.join(f'{r} {t_}' for t_, r in relations.items())} where {on} and {where}"


def corr_sql(graph: JoinGraph, p: dict[str, float], where: str = "true") -> str:
    rel = {n: sample_sql(graph, n, p) for n in graph.tables}
    q = o.number(inclusion_probability(graph, p))
    return f"select n sample_join, {q} p_inc, cast(n as double) / {q} estimate from ({join_sql(graph, rel, where)})"


# Hash families


@twin(f"select o_orderkey, ({AFFINE.a} * (o_custkey % {PRIME}) + {AFFINE.b}) % {PRIME} bucket from orders")
def hash_affine(spark, d):
    return t(spark, d, "orders").select("o_orderkey", AFFINE.bucket(F.col("o_custkey")).alias("bucket"))


@twin(f"select o_orderkey, {o.bucket('o_custkey', H['k0'])} bucket from orders")
def hash_poly(spark, d):
    return t(spark, d, "orders").select("o_orderkey", H["k0"].bucket(F.col("o_custkey")).alias("bucket"))


@twin(None)
def hash_seeded(spark, d):
    return t(spark, d, "orders").select("o_orderkey", SeededHash(SEED).bucket(F.col("o_custkey")).alias("bucket"))


@twin(f"select c_custkey, {o.sign('c_custkey', H['k0'])} xi from customer")
def sign_values(spark, d):
    return t(spark, d, "customer").select("c_custkey", SignFamily(H["k0"]).sign(F.col("c_custkey")).alias("xi"))


@twin(f"""with e as (select p_partkey, unnest(range(p_partkey, p_partkey + p_size + 1)) i from part)
select p_partkey, cast(sum(1 - 2 * ((bit_count(cast(i as bigint) & cast({SIGNS.mask} as bigint)) + {SIGNS.flip}) % 2)) as bigint) total from e group by p_partkey""")
def sign_range_sum(spark, d):
    """Sums of the signs of the p_size numbers from each part's key on, and one more."""
    return t(spark, d, "part").select("p_partkey", SIGNS.range_sums(F.col("p_partkey"), F.col("p_partkey") + F.col("p_size")).alias("total"))


@twin("select p_partkey, cast(('0x' || substr(md5(p_brand), 1, 7)) as bigint) folded from part")
def hash_string_key(spark, d):
    return t(spark, d, "part").select("p_partkey", fold_key(F.col("p_brand")).alias("folded"))


@twin(" union all ".join(f"select {n} draw, '{k}' class, c_custkey, {o.bucket('c_custkey', draw_hash(SEED, k, n))} bucket from customer" for n in range(5) for k in ("k0", "k1")))
def class_hashes(spark, d):
    """Buckets of every customer's key under five redraws of two classes' hashes."""
    from ..functions.hashing import drawn, drawn_hash

    met = t(spark, d, "customer").select("c_custkey").crossJoin(F.broadcast(drawn(spark, 5, SEED, ["k0", "k1"])))
    each = F.array(*[F.struct(F.lit(k).alias("class"), drawn_hash(k).bucket(F.col("c_custkey")).alias("bucket")) for k in ("k0", "k1")])
    return met.select(F.col("trial").cast("int").alias("draw"), "c_custkey", F.explode(each).alias("x")).select("draw", "x.class", "c_custkey", "x.bucket")


# Bernoulli samples

BP = {"orders": 0.2, "customer": 0.3}
RID = {"orders": "o_orderkey", "customer": "c_custkey", "part": "p_partkey", "supplier": "s_suppkey"}
LINE = ["l_orderkey", "l_partkey", "l_suppkey", "l_linenumber"]
SP = {"lineitem": 0.2, "part": 0.5, "supplier": 0.5}


def line_key():
    """Rows of lineitem have no short key: several columns are folded."""
    return fold_key(*[F.col(c) for c in LINE], F.col("l_quantity").cast("long"), F.floor(F.col("l_extendedprice")).cast("long"))


def bern_samples(spark, d, p):
    rid = {k: F.col(v) for k, v in RID.items()} | {"lineitem": line_key()}
    return {n: bernoulli.bernoulli_sample(t(spark, d, n), x, rid[n], ROW[f"row_{n}"]) for n, x in p.items()}


LINE_SQL = "cast(('0x' || substr(md5(" + " || chr(31) || ".join([f"cast({c} as varchar)" for c in LINE] + ["cast(cast(l_quantity as bigint) as varchar)", "cast(cast(floor(l_extendedprice) as bigint) as varchar)"]) + "), 1, 7)) as bigint)"


def bern_rel(p):
    return {n: f"(select * from {n} where {o.kept(LINE_SQL if n == 'lineitem' else RID[n], ROW[f'row_{n}'], x)})" for n, x in p.items()}


def bern_sql(graph, p, where="true"):
    q = 1.0
    for n in graph.tables:
        q *= p[n]
    return f"select n sample_join, {o.number(q)} p_inc, cast(n as double) / {o.number(q)} estimate from ({join_sql(graph, bern_rel(p), where)})"


@twin(f"select o_orderkey, o_custkey from {bern_rel({'orders': 0.2})['orders']}")
def bern_sample_orders(spark, d):
    return bern_samples(spark, d, {"orders": 0.2})["orders"].select("o_orderkey", "o_custkey")


@twin(bern_sql(TWO, BP))
def bern_join(spark, d):
    return bernoulli.estimate_bernoulli(TWO, bern_samples(spark, d, BP), BP)


@twin(bern_sql(TWO, BP, CITY + " and o_totalprice > 50000"))
def bern_join_filtered(spark, d):
    return bernoulli.estimate_bernoulli(TWO, bern_samples(spark, d, BP), BP, {"customer": CITY, "orders": "o_totalprice > 50000"})


@twin(bern_sql(STAR, SP))
def bern_star3(spark, d):
    return bernoulli.estimate_bernoulli(STAR, bern_samples(spark, d, SP), SP)


@twin(bern_sql(STAR, SP, "s_acctbal < 5000"))
def bern_star3_filtered(spark, d):
    return bernoulli.estimate_bernoulli(STAR, bern_samples(spark, d, SP), SP, {"supplier": "s_acctbal < 5000"})


REUSE = JoinGraph.of("customer.c_nationkey = supplier.s_nationkey")


@twin(" union all ".join(f"select '{name}' graph, sample_join, p_inc, estimate from ({sql})" for name, sql in (("orders-customer", bern_sql(TWO, BP)), ("customer-supplier", bern_sql(REUSE, {"customer": 0.3, "supplier": 0.5})))))
def bern_reuse_graphs(spark, d):
    """The same Bernoulli sample of customer under two join graphs, which coordinated samples can't serve."""
    p = BP | {"supplier": 0.5}
    s = bern_samples(spark, d, p)
    one = bernoulli.estimate_bernoulli(TWO, s, p).select(F.lit("orders-customer").alias("graph"), "*")
    return one.unionByName(bernoulli.estimate_bernoulli(REUSE, s, p).select(F.lit("customer-supplier").alias("graph"), "*"))


@twin(f"""with s as (select {', '.join(f"cast(count(*) filter ({o.kept(RID[n], ROW[f'row_{n}'], BP[n])}) as bigint) {n}" for n in ('orders',))} from orders) select n sample_join, {o.number(1 / (0.2 * 0.3))} step,
 cast(n as double) * {o.number(1 / (0.2 * 0.3))} estimate from ({join_sql(TWO, bern_rel(BP))})""")
def bern_steps(spark, d):
    step = bernoulli.bernoulli_step(0.2, 0.3)
    return bernoulli.estimate_bernoulli(TWO, bern_samples(spark, d, BP), BP).select("sample_join", F.lit(step).alias("step"), (F.col("sample_join").cast("double") * step).alias("estimate"))


# Frequency thresholds

K1, K2 = 40, 5


@twin(o.freq("orders", "o_custkey", "o_totalprice > 50000"))
def key_freq(spark, d):
    return exact.key_frequencies(t(spark, d, "orders"), "o_custkey", F.col("o_totalprice") > 50000)


@twin(f"select v, f, least(1.0, cast(f as double) / {K1}) probability from ({o.freq('orders', 'o_custkey')})")
def ftc_prob(spark, d):
    return exact.key_frequencies(t(spark, d, "orders"), "o_custkey").select("v", "f", threshold.ftc_probability(F.col("f"), F.lit(K1)).alias("probability"))


def ftc_rel(table, key, k):
    return f"(select x.*, f from {table} x join (select v, f from ({o.freq(table, key)}) where {o.bucket('v', H['k0'])} * {k} <= f * {PRIME}) y on x.{key} = y.v)"


@twin(f"select o_orderkey, o_custkey, f from {ftc_rel('orders', 'o_custkey', K1)}")
def ftc_sample_orders(spark, d):
    return threshold.ftc_sample(t(spark, d, "orders"), "o_custkey", K1, H["k0"]).select("o_orderkey", "o_custkey", "f")


def ftc_sql(c1="true", c2="true", form="ht", left=("orders", "o_custkey", K1), right=("customer", "c_custkey", K2)):
    (ta, ka, k1), (tb, kb, k2) = left, right
    each = f"cast(c1 * c2 as double) / least(1.0, cast(f1 as double) / {k1}, cast(f2 as double) / {k2})"
    if form == "printed":
        each = f"case when f1 >= {k1} and f2 >= {k2} then cast(c1 * c2 as double) when f2 >= {k2} then cast({k1} * c2 as double) when f1 >= {k1} then cast(c1 * {k2} as double) else c1 * c2 * greatest({k1} / cast(f1 as double), {k2} / cast(f2 as double)) end"
    side = lambda rel, key, c, n: f"(select {key} v, max(f) f{n}, count(*) filter ({c}) c{n} from {rel} group by 1)"
    return f"select count(*) sampled_values, round(coalesce(sum({each}), 0.0), 6) estimate from {side(ftc_rel(ta, ka, k1), ka, c1, 1)} join {side(ftc_rel(tb, kb, k2), kb, c2, 2)} using (v)"


def ftc_run(spark, d, filters=(None, None), form="horvitz_thompson"):
    s1 = threshold.ftc_sample(t(spark, d, "orders"), "o_custkey", K1, H["k0"])
    s2 = threshold.ftc_sample(t(spark, d, "customer"), "c_custkey", K2, H["k0"])
    return threshold.estimate_ftc(s1, s2, "o_custkey", "c_custkey", K1, K2, filters, form).withColumn("estimate", F.round("estimate", 6))


@twin(ftc_sql())
def ftc_join(spark, d):
    return ftc_run(spark, d)


@twin(ftc_sql("o_totalprice > 50000", CITY))
def ftc_join_filtered(spark, d):
    return ftc_run(spark, d, (F.col("o_totalprice") > 50000, F.expr(CITY)))


@twin(ftc_sql("o_totalprice > 50000", CITY, "printed"))
def ftc_join_filtered_printed(spark, d):
    return ftc_run(spark, d, (F.col("o_totalprice") > 50000, F.expr(CITY)), "as_printed")


@twin(f"select k, round(sum(f * least(1.0, cast(f as double) / k)), 6) expected_rows from ({o.freq('orders', 'o_custkey')}), (values (1), (10), (20), (50), (100), (1000)) ks(k) group by k")
def ftc_size_curve(spark, d):
    freq = exact.key_frequencies(t(spark, d, "orders"), "o_custkey")
    ks = spark.createDataFrame([(k,) for k in (1, 10, 20, 50, 100, 1000)], "k int")
    return freq.crossJoin(F.broadcast(ks)).groupBy("k").agg(F.round(F.sum(F.col("f") * threshold.ftc_probability(F.col("f"), F.col("k"))), 6).alias("expected_rows"))


# Correlated samples

P2 = {"orders": 0.2, "customer": 0.2}
UNEVEN = {"orders": 0.1, "customer": 0.4}


@twin(f"select o_orderkey, o_custkey, {o.bucket('o_custkey', H['k0'])} h_k0 from {sample_sql(TWO, 'orders', P2)}")
def corr_sample_orders(spark, d):
    return correlated.correlated_sample(t(spark, d, "orders"), TWO, "orders", 0.2, H, ("o_orderkey", "o_custkey"), with_hash=True)


@twin(f"select c_custkey, c_nationkey from {sample_sql(TWO, 'customer', P2)}")
def corr_sample_customer(spark, d):
    return correlated.correlated_sample(t(spark, d, "customer"), TWO, "customer", 0.2, H, ("c_custkey", "c_nationkey"))


@twin("select count(*) total, least(1.0, cast(300 as double) / count(*)) p from customer")
def corr_p_from_size(spark, d):
    total = t(spark, d, "customer").count()
    return spark.createDataFrame([(total, probability_from_size(300, total))], "total long, p double")


@twin(corr_sql(TWO, P2))
def corr_join(spark, d):
    return correlated.estimate_correlated(TWO, samples(spark, d, TWO, P2), P2)


@twin(corr_sql(TWO, UNEVEN))
def corr_join_uneven_p(spark, d):
    return correlated.estimate_correlated(TWO, samples(spark, d, TWO, UNEVEN), UNEVEN)


LATE = {
    "range": ("o_totalprice > 50000", CITY),
    "in_list": ("o_orderstatus in ('F', 'O')", "c_mktsegment in ('BUILDING', 'MACHINERY')"),
    "like": ("o_orderpriority like '1%'", "c_name like '%1%'"),
    "conjunction": ("o_totalprice > 50000 and not o_orderstatus = 'P'", "c_acctbal between 0 and 5000 and c_nationkey <> 3"),
}


@twin(" union all ".join(f"select '{k}' late, sample_join, p_inc, estimate from ({corr_sql(TWO, P2, f'({a}) and ({b})')})" for k, (a, b) in LATE.items()))
def corr_join_filtered(spark, d):
    """Four sets of filters from one pair of samples, each read once."""
    return correlated.estimate_filters(TWO, samples(spark, d, TWO, P2), P2, {k: {"orders": a, "customer": b} for k, (a, b) in LATE.items()})


@twin(corr_sql(TWO, P2, "o_totalprice < c_acctbal * 20"))
def corr_join_theta(spark, d):
    return correlated.estimate_residual(TWO, samples(spark, d, TWO, P2), P2, F.col("o_totalprice") < F.col("c_acctbal") * 20, operands={"orders": ("o_totalprice",), "customer": ("c_acctbal",)})


@twin(" union all ".join(f"select {o.number(p)} p, sample_join, estimate from ({corr_sql(TWO, {'orders': p, 'customer': p})})" for p in (0.2, 0.1, 0.05)))
def corr_shrink(spark, d):
    """Smaller samples out of stored ones."""
    stored = {n: correlated.correlated_sample(df, TWO, n, 0.2, H, with_hash=True) for n, df in tables(spark, d, TWO).items()}
    out = None
    for p in (0.2, 0.1, 0.05):
        small = {n: correlated.shrink(s, TWO, n, p, H) for n, s in stored.items()}
        one = correlated.estimate_correlated(TWO, small, {"orders": p, "customer": p}).select(F.lit(p).alias("p"), "sample_join", "estimate")
        out = one if out is None else out.unionByName(one)
    return out


def self_sql(p):
    one = sample_sql(SELF, "left", {"left": p}, "orders")
    return f"select cast(sum(c * c) as bigint) sample_join, {o.number(p)} p_inc, cast(sum(c * c) as double) / {o.number(p)} estimate from (select o_custkey, count(*) c from {one} group by 1)"


@twin(self_sql(0.2))
def corr_self_join(spark, d):
    s = correlated.correlated_sample(t(spark, d, "orders"), SELF, "left", 0.2, H)
    return correlated.estimate_correlated(SELF, {"left": s, "right": s}, {"left": 0.2, "right": 0.2})


@twin(ftc_sql(right=("orders", "o_custkey", K1)))
def ftc_self_join(spark, d):
    s = threshold.ftc_sample(t(spark, d, "orders"), "o_custkey", K1, H["k0"])
    return threshold.estimate_ftc(s, s, "o_custkey", "o_custkey", K1, K1).withColumn("estimate", F.round("estimate", 6))


@twin(corr_sql(TWO, P2, "true").replace("select n sample_join", "select n sample_join"))
def corr_union_parts(spark, d):
    """Samples of parts of a table are the sample of the table: appended data needs no rebuild."""
    orders = t(spark, d, "orders")
    parts = [correlated.correlated_sample(orders.where(c), TWO, "orders", 0.2, H) for c in ("o_orderkey % 3 = 0", "o_orderkey % 3 <> 0")]
    s = {"orders": parts[0].unionByName(parts[1]), "customer": correlated.correlated_sample(t(spark, d, "customer"), TWO, "customer", 0.2, H)}
    return correlated.estimate_correlated(TWO, s, P2)


@twin(f"""select count(*) sample_join, {o.number(0.2)} p_inc, cast(count(*) as double) / {o.number(0.2)} estimate from {sample_sql(TWO, 'orders', P2)} x
where exists (select 1 from {sample_sql(TWO, 'customer', P2)} y where x.o_custkey = y.c_custkey)""")
def corr_semi_join(spark, d):
    return correlated.estimate_semi(TWO, samples(spark, d, TWO, P2), P2, "orders", "customer")


@twin(f"select round(cast(sum(cast(round(o_totalprice * 100) as bigint)) as double) / {o.number(0.2)}, 6) estimate from {sample_sql(TWO, 'orders', P2)} x join {sample_sql(TWO, 'customer', P2)} y on x.o_custkey = y.c_custkey where {CITY}")
def corr_join_sum(spark, d):
    """Sum of the orders' cents over the filtered join."""
    cents = F.round(F.col("o_totalprice") * 100).cast("long").cast("decimal(38,0)")
    return correlated.estimate_sum(TWO, samples(spark, d, TWO, P2), P2, "orders", cents, {"customer": CITY}).withColumn("estimate", F.round("estimate", 6))


@twin(f"select c_mktsegment, n sample_join, {o.number(0.2)} p_inc, cast(n as double) / {o.number(0.2)} estimate from (select c_mktsegment, count(*) n from {sample_sql(TWO, 'orders', P2)} x join {sample_sql(TWO, 'customer', P2)} y on x.o_custkey = y.c_custkey group by 1)")
def corr_group_by(spark, d):
    return correlated.estimate_correlated(TWO, samples(spark, d, TWO, P2), P2, group_by={"customer": ("c_mktsegment",)})


@twin(f"select c_mktsegment, o_orderstatus, n sample_join, cast(n as double) / {o.number(0.2)} estimate from (select c_mktsegment, o_orderstatus, count(*) n from {sample_sql(TWO, 'orders', P2)} x join {sample_sql(TWO, 'customer', P2)} y on x.o_custkey = y.c_custkey group by rollup (c_mktsegment, o_orderstatus))")
def corr_rollup(spark, d):
    s = samples(spark, d, TWO, P2)
    n = exact.join_size(TWO, s, group_by={"customer": ("c_mktsegment",), "orders": ("o_orderstatus",)})
    return n.rollup("c_mktsegment", "o_orderstatus").agg(F.sum("n").alias("n")).select("c_mktsegment", "o_orderstatus", F.col("n").cast("long").alias("sample_join"), (F.col("n").cast("double") / 0.2).alias("estimate"))


def vectors_sql(graph, relations):
    """Join rows by class values."""
    first = {}
    for a, k in graph.classes().items():
        first.setdefault(k, a)
    cols = ", ".join(f"{a} {k}" for k, a in first.items())
    names = ", ".join(first)
    on = " and ".join(f"{a} = {b}" for a, b in graph.edges)
    return f"select {names}, n from (select {cols}, count(*) n from {', '.join(f'{r} {x}' for x, r in relations.items())} where {on} group by all)"


CI = {"orders": 0.2, "customer": 0.2}


@twin(f"""with g as (select o_custkey, count(*) n from {sample_sql(TWO, 'orders', CI)} x join {sample_sql(TWO, 'customer', CI)} y on x.o_custkey = y.c_custkey group by 1),
m as (select cast(sum(n) as bigint) s, cast(sum(n * n) as double) q, count(*) c from g)
select s sample_join, cast(s as double) / {o.number(0.2)} estimate, round({o.number((1 / 0.2 - 1) / 0.2)} * q, 3) variance, round(greatest(0.0, s / {o.number(0.2)} - 1.96 * sqrt({o.number((1 / 0.2 - 1) / 0.2)} * q)), 3) lo,
 round(s / {o.number(0.2)} + 1.96 * sqrt({o.number((1 / 0.2 - 1) / 0.2)} * q), 3) hi, c < 30 few from m""")
def corr_ci(spark, d):
    out = correlated.estimate_with_interval(TWO, samples(spark, d, TWO, CI), CI)
    return out.withColumns({c: F.round(c, 3) for c in ("variance", "lo", "hi")})


# Join graphs

#: Lines, returned lines and parts: two classes, one of them in three tables.
RETURNS = JoinGraph.of("lineitem.l_partkey = returned.l_partkey", "lineitem.l_suppkey = returned.l_suppkey", "lineitem.l_partkey = part.p_partkey")
RETURNS_SQL = {"lineitem": "lineitem", "returned": "(select * from lineitem where l_returnflag = 'R')", "part": "part"}
PS = plan_probabilities(STAR, "lineitem", 0.09)
PC = plan_probabilities(CHAIN, "orders", 0.09)
P4 = plan_probabilities(STAR4, "lineitem", 0.25)
PY = plan_probabilities(CYCLE, "lineitem", 0.49)


_values = " union all ".join(f"select distinct '{a}' attribute, '{k}' class, {a.split('.')[1]} v from {RETURNS_SQL[a.split('.')[0]]} where {a.split('.')[1]} is not null" for a, k in RETURNS.classes().items())


@twin(f"""with x as materialized ({_values}), n as (select class, count(distinct attribute) n from x group by 1),
s as (select class, count(*) shared_values from (select class, v, count(*) m from x group by all) join n using (class) where m = n group by 1)
select attribute, class, count(*) distinct_values, coalesce(any_value(shared_values), 0) shared_values from x left join s using (class) group by all""")
def eq_classes_example(spark, d):
    """Classes of the attributes of a join of three tables: each attribute's values, and those that all of its class have."""
    lines = t(spark, d, "lineitem")
    read, classes = {"lineitem": lines, "returned": lines.where("l_returnflag = 'R'"), "part": t(spark, d, "part")}, RETURNS.classes()
    each = [read[a.split(".")[0]].select(F.lit(a).alias("attribute"), F.lit(k).alias("class"), F.col(a.split(".")[1]).alias("v")) for a, k in classes.items()]
    values = reduce(DataFrame.unionByName, each).where("v is not null").distinct()
    members = reduce(lambda out, k: F.when(F.col("class") == k, list(classes.values()).count(k)).otherwise(out), RETURNS.class_names(), F.lit(0))
    shared = values.groupBy("class", "v").count().where(F.col("count") == members).groupBy("class").agg(F.count(F.lit(1)).alias("shared_values"))
    own = values.groupBy("attribute", "class").agg(F.count(F.lit(1)).alias("distinct_values"))
    return own.join(F.broadcast(shared), "class", "left").select("attribute", "class", "distinct_values", F.coalesce("shared_values", F.lit(0)).alias("shared_values"))


@twin(f"select l_orderkey, l_linenumber, l_partkey, l_suppkey from {sample_sql(STAR, 'lineitem', PS)}")
def corr_sample_lineitem(spark, d):
    return correlated.correlated_sample(t(spark, d, "lineitem"), STAR, "lineitem", PS["lineitem"], H, ("l_orderkey", "l_linenumber", "l_partkey", "l_suppkey"))


_INC = {"star": (STAR, PS, 0.09), "uneven": (TWO, UNEVEN, 0.1), "chain": (CHAIN, PC, 0.09)}


@twin(" union all ".join(f"select '{name}' graph, round({o.number(q)}, 9) p_inc, sample_join from ({corr_sql(g, p)})" for name, (g, p, q) in _INC.items()))
def p_inc(spark, d):
    """The probability that an output row comes out of the samples, and how many did."""
    each = [correlated.estimate_correlated(g, samples(spark, d, g, p), p).select(F.lit(name).alias("graph"), F.round("p_inc", 9).alias("p_inc"), "sample_join") for name, (g, p, _) in _INC.items()]
    return reduce(DataFrame.unionByName, each)


def corr_query(graph, p, filters=None):
    return lambda spark, d: correlated.estimate_correlated(graph, samples(spark, d, graph, p), p, filters)


for _name, _graph, _p, _filters, _where in (
    ("corr_star3", STAR, PS, None, "true"),
    ("corr_chain3", CHAIN, PC, None, "true"),
    ("corr_star4", STAR4, P4, None, "true"),
    ("corr_cycle", CYCLE, PY, None, "true"),
    ("corr_star3_filtered", STAR, PS, {"supplier": "s_acctbal < 5000", "part": "p_size < 30"}, "s_acctbal < 5000 and p_size < 30"),
):
    QUERIES[_name], ORACLES[_name] = corr_query(_graph, _p, _filters), corr_sql(_graph, _p, _where)


@twin(" union all ".join(f"select '{n}' graph, '{x}' table_name, {w} classes, round(pow(0.09::double, cast({w} as double) / {a}), 9) p, (select count(*) from {sample_sql(g, x, p)}) sampled" for n, g, anchor, p in (("star", STAR, "lineitem", PS), ("chain", CHAIN, "orders", PC)) for a in [g.width(anchor)] for x, w in ((y, g.width(y)) for y in g.tables)))
def plan_probs(spark, d):
    """Planned probabilities, and the rows of the tables that they let into the samples."""
    each = [
        correlated.correlated_sample(t(spark, d, x), g, x, p[x], H).agg(F.lit(n).alias("graph"), F.lit(x).alias("table_name"), F.lit(g.width(x)).alias("classes"), F.lit(round(p[x], 9)).alias("p"), F.count(F.lit(1)).alias("sampled"))
        for n, g, p in (("star", STAR, PS), ("chain", CHAIN, PC)) for x in g.tables
    ]
    return reduce(DataFrame.unionByName, each)


@twin("select 'orders' table_name, round(count(*) * (0.1::double - 0.1::double), 6) wasted from orders union all select 'customer', round(count(*) * (0.4::double - 0.1::double), 6) from customer")
def sampling_waste_report(spark, d):
    rows = {n: df.count() for n, df in tables(spark, d, TWO).items()}
    return spark.createDataFrame([(k, round(v, 6)) for k, v in sampling_waste(TWO, UNEVEN, rows).items()], "table_name string, wasted double")


QUERIES["sampling_waste"], ORACLES["sampling_waste"] = QUERIES.pop("sampling_waste_report"), ORACLES.pop("sampling_waste_report")

TALK = JoinGraph.of("a.conv_id = b.conv_id", "a.turn = b.turn")
PT = plan_probabilities(TALK, "a", 0.25)


@twin(f"select n sample_join, {o.number(inclusion_probability(TALK, PT))} p_inc, cast(n as double) / {o.number(inclusion_probability(TALK, PT))} estimate from (select count(*) n from {sample_sql(TALK, 'a', PT, 'conversations')} a join {sample_sql(TALK, 'b', PT, 'conversations')} b on a.conv_id = b.conv_id and a.turn = b.turn)")
def corr_composite_key(spark, d):
    s = correlated.correlated_sample(t(spark, d, "conversations"), TALK, "a", PT["a"], H)
    return correlated.estimate_correlated(TALK, {"a": s, "b": s}, PT)


# Variances of samplers


def pairs(spark, d, c1=None, c2=None, how="inner"):
    return exact.pair_frequencies(exact.key_frequencies(t(spark, d, "orders"), "o_custkey", c1), exact.key_frequencies(t(spark, d, "customer"), "c_custkey", c2), how)


def moment_twin(name, expression, sql, filtered=False, how="inner"):
    def run(spark, d):
        p = pairs(spark, d, F.col("o_totalprice") > 50000, F.expr(CITY), how) if filtered else pairs(spark, d, how=how)
        return var.moments(p, *(("f1_c", "f2_c") if filtered else ("f1", "f2"))).select(*[F.round(x, 3).alias(n) for n, x in expression().items()])

    rel = o.pairs("full join" if how == "outer" else "join", c1="o_totalprice > 50000", c2=CITY)
    if filtered:
        rel = f"select v, f1_c f1, f2_c f2 from ({rel})"
    QUERIES[name] = run
    ORACLES[name] = f"select {', '.join(f'round({x}, 3) {n}' for n, x in sql.items())} from (select {o.MOMENTS} from ({rel}))"


N = o.number
_w = 1 / 0.1 - 1
_bern = f"{N(_w * _w)} * j + {N(_w)} * e + {N(_w)} * d"
moment_twin("var_bern", lambda: {"variance": var.var_bernoulli(0.1, 0.1)}, {"variance": _bern})
moment_twin("var_bern_filtered", lambda: {"variance": var.var_bernoulli(0.1, 0.1)}, {"variance": _bern}, filtered=True)
moment_twin("var_bern_approx", lambda: {"exact": var.var_bernoulli(0.001, 0.001), "approx": var.var_bernoulli(0.001, 0.001, True)}, {"exact": f"{N((1 / 0.001 - 1) ** 2)} * j + {N(1 / 0.001 - 1)} * e + {N(1 / 0.001 - 1)} * d", "approx": f"{N((1 / 0.001) * (1 / 0.001))} * j + {N(1 / 0.001)} * e + {N(1 / 0.001)} * d"})
moment_twin("var_slope", lambda: {"bern": var.dvar_dp("bern", 0.1), "corr": var.dvar_dp("corr", 0.1)}, {"bern": f"{N(-2 * (1 / 0.1 - 1) / (0.1 * 0.1))} * j - (d + e) / {N(0.1 * 0.1)}", "corr": f"-c / {N(0.1 * 0.1)}"})
moment_twin("var_corr", lambda: {"variance": var.var_correlated(0.1)}, {"variance": f"{N(1 / 0.1 - 1)} * c"})
moment_twin("var_corr_filtered", lambda: {"variance": var.var_correlated(0.1)}, {"variance": f"{N(1 / 0.1 - 1)} * c"}, filtered=True)
moment_twin("var_corr_approx", lambda: {"exact": var.var_correlated(0.001), "approx": var.var_correlated(0.001, True)}, {"exact": f"{N(1 / 0.001 - 1)} * c", "approx": f"{N(1 / 0.001)} * c"})
moment_twin("sketch_vs_corr", lambda: {"n2": F.col("n2"), "bound": 2 * F.col("n2") / 82}, {"n2": "n2", "bound": "2 * n2 / 82"})


@twin(f"with m as (select 'plain' variant, {o.MOMENTS} from ({o.pairs()}) union all select 'replicated', {o.MOMENTS} from (select v, f1, f2 * 50 f2 from ({o.pairs()}))) select variant, round(case when c - (d + e) > 0 then j / (c - (d + e) + j) end, 9) p from m")
def crossover_p(spark, d):
    p = pairs(spark, d)
    many = p.withColumn("f2", F.col("f2") * 50)
    out = [var.moments(x).select(F.lit(n).alias("variant"), F.round(var.crossover_probability(), 9).alias("p")) for n, x in (("plain", p), ("replicated", many))]
    return out[0].unionByName(out[1])


_ratio = f"1 / least(1.0, least(1.0, cast(f1 as double) / {K1}), least(1.0, cast(f2 as double) / {K2}))"


@twin(f"select round(sum(({_ratio} - 1) * f1 * f1 * f2 * f2), 3) variance from ({o.pairs()})")
def var_ftc(spark, d):
    return var.var_ftc(pairs(spark, d), K1, K2).select(F.round("variance", 3).alias("variance"))


@twin(f"select round({K2 - 1} * cast(sum(f1 * f1) as double), 3) \"unique\", round(sum((greatest({K1} / cast(f1 as double), {K2} / cast(f2 as double)) - 1) * f1 * f1 * f2 * f2), 3) probabilistic from ({o.pairs()})")
def var_ftc_approx(spark, d):
    p = pairs(spark, d)
    a = var.var_ftc(p, K1, K2, approx="unique").select(F.round("variance", 3).alias("unique"))
    return a.crossJoin(F.broadcast(var.var_ftc(p, K1, K2, approx="probabilistic").select(F.round("variance", 3).alias("probabilistic"))))


_star = vectors_sql(STAR, {x: x for x in STAR.tables})


@twin(f"""with f as (select l_partkey k0, l_suppkey k1, count(*) f from lineitem group by 1, 2), r as (select k0, k1, f, x, y from f join (select p_partkey k0, count(*) x from part group by 1) using (k0) join (select s_suppkey k1, count(*) y from supplier group by 1) using (k1)),
b as (select cast(sum(f * x * x * y * y) as double) l, cast(sum(f * x * y * y) as double) lp, cast(sum(f * x * x * y) as double) ls, cast(sum(x * y * f * f) as double) ps, cast(sum(f * x * y) as double) lps from r),
p as (select cast(sum(x * g * g) as double) p from (select k0, x, sum(f * y) g from r group by 1, 2)), s as (select cast(sum(y * g * g) as double) s from (select k1, y, sum(f * x) g from r group by 1, 2))
select round({N(9.0)} * l + {N(4.0)} * p + {N(4.0)} * s + {N(36.0)} * lp + {N(36.0)} * ls + {N(16.0)} * ps + {N(144.0)} * lps, 3) variance from b, p, s""")
def var_bern_star3(spark, d):
    p = {"lineitem": 0.1, "part": 0.2, "supplier": 0.2}
    return var.var_bernoulli_n(STAR, tables(spark, d, STAR), p).select(F.round("variance", 3).alias("variance"))


_q = class_probabilities(STAR, PS)
_a, _b = 1 / _q["k0"] - 1, 1 / _q["k1"] - 1


@twin(f"""with v as ({_star}), s as (select (select cast(sum(g * g) as double) from (select sum(n) g from v group by k0)) a, (select cast(sum(g * g) as double) from (select sum(n) g from v group by k1)) b, (select cast(sum(n * n) as double) from v) c)
select round({N(_a)} * a + {N(_b)} * b + {N(_a * _b)} * c, 3) variance from s""")
def var_corr_star3(spark, d):
    return correlated.var_correlated_n(STAR, tables(spark, d, STAR), PS).select(F.round("variance", 3).alias("variance"))


@twin(f"select round({N(1 / inclusion_probability(STAR, PS) - 1)} * cast(sum(n * n) as double), 3) variance from ({_star})")
def var_corr_star3_printed(spark, d):
    return correlated.var_correlated_n(STAR, tables(spark, d, STAR), PS, "as_printed").select(F.round("variance", 3).alias("variance"))


# Frequent values

HOT = draw_hash(SEED, "hot")
HOT_SQL = f"""(select o_orderkey, case when row_number() over (partition by o_custkey order by o_orderkey) > 1 and {o.bucket('o_orderkey', HOT)} < {int(0.1 * PRIME)} then (select min(o_custkey) from orders) else o_custkey end o_custkey, o_totalprice, o_orderstatus from orders)"""
M = 20


def hot_orders(spark, d):
    return plant_hot_key(t(spark, d, "orders"), "o_custkey", "o_orderkey", HOT)


def heavy_lists(spark, d):
    o1 = heavy.exact_frequent(exact.key_frequencies(hot_orders(spark, d), "o_custkey"), M)
    c1 = exact.key_frequencies(t(spark, d, "customer"), "c_custkey")
    # Keys of customer are unique, so all of them are known: what counts is the fact table's list.
    return heavy.frequent_values(o1, c1.select("v", F.col("f").alias("est"), F.lit(0).cast("long").alias("err")), 0.1)


_heavy = f"(select x.v, x.f est1, y.f est2 from (select v, f from ({o.freq(HOT_SQL, 'o_custkey')}) order by f desc, v limit {M}) x join ({o.freq('customer', 'c_custkey')}) y on x.v = y.v)"
_light = f"(select count(*) n from (select * from {HOT_SQL} where {o.kept('o_custkey', H['k0'], 0.2)}) x join {sample_sql(TWO, 'customer', P2)} y on x.o_custkey = y.c_custkey where x.o_custkey not in (select v from {_heavy})"


@twin("select cast(40 as bigint) listed, cast(0 as bigint) violated, cast(0 as bigint) missed")
def fss_bounds(spark, d):
    """Summaries beside true counts: values listed, those without est - err <= f <= est, and those that are not listed
    though they occur more often than the least listed count."""
    found = heavy.summarise(hot_orders(spark, d).repartition(4, "o_orderkey"), "o_custkey", 40, 512)
    true = exact.key_frequencies(hot_orders(spark, d), "o_custkey").select("v", "f")
    least = found.agg(F.min("est").alias("least"))
    both = true.join(found, "v", "left").crossJoin(F.broadcast(least))
    holds = (F.col("est") - F.col("err") <= F.col("f")) & (F.col("f") <= F.col("est"))
    return both.agg(F.count("est").alias("listed"), F.count_if(F.col("est").isNotNull() & ~holds).alias("violated"), F.count_if(F.col("est").isNull() & (F.col("f") > F.col("least"))).alias("missed"))


@twin(None)
def corr_heavy_one_pass(spark, d):
    """Sample and frequent values from one pass: orders under high skew joined with themselves, the interval that the
    lists' errors leave, and the true size."""
    g, p = JoinGraph.of("x.o_custkey = y.o_custkey"), {"x": 0.2, "y": 0.2}
    path = f"{shared_folder(spark).rstrip('/')}/{uuid.uuid4().hex}"
    skewed = hot_orders(spark, d).repartition(4, "o_orderkey")
    heavy.sample_and_summary(skewed, "o_custkey", included(H["k0"], F.col("o_custkey"), 0.2), 200, 1024, ("o_orderkey",)).write.parquet(path)
    sample, listed = heavy.split(spark.read.parquet(path), "o_custkey", 200)
    found = heavy.estimate_one_pass(g, {"x": sample, "y": sample}, {"x": listed, "y": listed}, p, 0.5)
    true = exact.exact_join_size(g, {"x": hot_orders(spark, d), "y": hot_orders(spark, d)})
    return found.crossJoin(F.broadcast(true))


def _recommended():
    w = lambda p: f"1 / {N(p)} - 1"
    rows = []
    for p in (0.001, 0.01, 0.1):
        k = o.budget(p, ["n1", "n2"])
        for m, v in (("bern", f"({w(p)}) * ({w(p)}) * j + ({w(p)}) * e + ({w(p)}) * d"), ("corr", f"({w(p)}) * c"), ("sign", f"(a * b + j * j - 2 * c) / {k}")):
            rows.append(f"select {N(p)} p, '{m}' as \"method\", sqrt(greatest(0, {v})) / j relative_error from m")
    return f"with m as materialized (select {o.MOMENTS} from ({o.pairs('full join')})), r as ({' union all '.join(rows)}) select p, \"method\", round(relative_error, 6) relative_error, row_number() over (partition by p order by relative_error, \"method\") = 1 recommended from r"


@twin(_recommended())
def recommend_method(spark, d):
    """Which method has the smallest predicted error for a budget, without filters."""
    f1, f2 = (exact.key_frequencies(t(spark, d, n), c) for n, c in (("orders", "o_custkey"), ("customer", "c_custkey")))
    return recommend(exact.pair_frequencies(f1, f2, "full"), [0.001, 0.01, 0.1])


@twin(f"select v, est1, cast(0 as bigint) err1, est2, cast(0 as bigint) err2 from {_heavy}")
def frequent_values(spark, d):
    return heavy_lists(spark, d)


@twin(f"select v, f est, cast(0 as bigint) err from ({o.freq(HOT_SQL, 'o_custkey')}) order by f desc, v limit {M}")
def heavy_exact(spark, d):
    return heavy.exact_frequent(exact.key_frequencies(hot_orders(spark, d), "o_custkey"), M)


@twin(None)
def heavy_approx_top_k(spark, d):
    return heavy.approximate_frequent(hot_orders(spark, d), "o_custkey", M)


def hot_samples(spark, d):
    return {"orders": correlated.correlated_sample(hot_orders(spark, d), TWO, "orders", 0.2, H), "customer": correlated.correlated_sample(t(spark, d, "customer"), TWO, "customer", 0.2, H)}


@twin(f"select h heavy, n light, h + n / {N(0.2)} estimate from (select cast(sum(est1 * est2) as double) h from {_heavy}), {_light})")
def corr_heavy_join(spark, d):
    return heavy.estimate_hybrid(TWO, hot_samples(spark, d), P2, heavy_lists(spark, d))


@twin(f"select round({N(1 / 0.2 - 1)} * cast(sum(f1 * f1 * f2 * f2) as double), 3) variance, cast(0 as bigint) overshoot from ({o.pairs(left=HOT_SQL)}) where v not in (select v from {_heavy})")
def corr_heavy_variance(spark, d):
    p = exact.pair_frequencies(exact.key_frequencies(hot_orders(spark, d), "o_custkey"), exact.key_frequencies(t(spark, d, "customer"), "c_custkey"))
    return heavy.hybrid_error(heavy_lists(spark, d), p, 0.2).select(F.round("variance", 3).alias("variance"), "overshoot")


_hb = f"(select count(*) n from (select * from {HOT_SQL} where {o.kept('o_orderkey', ROW['row_orders'], 0.2)}) x join (select * from customer where {o.kept('c_custkey', ROW['row_customer'], 0.5)}) y on x.o_custkey = y.c_custkey where o_totalprice > 50000 and x.o_custkey in (select v from {_heavy}))"


@twin(f"select h.n heavy, l.n light, h.n / {N(0.2 * 0.5)} + l.n / {N(0.2)} estimate from {_hb} h, {_light} and o_totalprice > 50000) l")
def corr_heavy_filtered(spark, d):
    b = {"orders": 0.2, "customer": 0.5}
    rows = {"orders": bernoulli.bernoulli_sample(hot_orders(spark, d), 0.2, F.col("o_orderkey"), ROW["row_orders"]), "customer": bernoulli.bernoulli_sample(t(spark, d, "customer"), 0.5, F.col("c_custkey"), ROW["row_customer"])}
    return heavy.estimate_hybrid_filtered(TWO, hot_samples(spark, d), P2, heavy_lists(spark, d), rows, b, {"orders": "o_totalprice > 50000"})


# True sizes


@twin(join_sql(TWO, {x: x for x in TWO.tables}).replace(" n from", " join_size from"))
def exact_two(spark, d):
    return exact.exact_join_size(TWO, tables(spark, d, TWO))


@twin(join_sql(STAR, {x: x for x in STAR.tables}).replace(" n from", " join_size from"))
def exact_star3(spark, d):
    return exact.exact_join_size(STAR, tables(spark, d, STAR))


@twin(join_sql(TWO, {x: x for x in TWO.tables}, CITY + " and o_totalprice > 50000").replace(" n from", " join_size from"))
def exact_filtered(spark, d):
    return exact.exact_join_size(TWO, tables(spark, d, TWO), {"customer": CITY, "orders": "o_totalprice > 50000"})
