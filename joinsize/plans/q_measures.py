"""Registered queries on accuracy and cost: repeated trials of the experiment workloads, each with its SQL twin."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from ..functions.hashing import PRIME, FoldedHash, draw_hash, drawn, drawn_hash
from ..operators import correlated, exact, sketch
from . import oracle as o
from ..operators.threshold import thresholds
from . import report, trials
from . import variance as var
from .graph import JoinGraph, class_probabilities, inclusion_probability, plan_probabilities
from .q_sampling import CHAIN, HOT_SQL, LINE_SQL, STAR, TWO, H, M, hot_orders, join_sql, line_key, sample_sql, samples, t
from .workloads import dedupe_keys, pad_unmatched_keys, replicate_rows

QUERIES: dict = {}
ORACLES: dict[str, str] = {}
N = o.number
RUNS = 500
SEED = 11
PS = [0.001, 0.002, 0.005, 0.01, 0.02, 0.05, 0.1]
COPIES = draw_hash(SEED, "copies")
#: Apart enough for all keys, and small enough for fifteen steps to stay below the prime of the hashes.
PAD = 1 << 27


def twin(sql):
    def put(f):
        QUERIES[f.__name__] = f
        if sql is not None:
            ORACLES[f.__name__] = sql
        return f

    return put


# Frequencies, rows and trials of a pair of tables. A side is (relation for SQL, key, row id, frame).


class Pair:
    """Two tables of an experiment, with filters perhaps, in both engines."""

    def __init__(self, fact, dim, fact_sql="orders", dim_sql="customer", keys=("o_custkey", "c_custkey"), rids=("o_orderkey", "c_custkey"), cond=("true", "true")):
        self.fact, self.dim, self.sql_, self.keys, self.rids, self.cond = fact, dim, (fact_sql, dim_sql), keys, rids, cond

    def frames(self, spark, d):
        return self.fact(spark, d), self.dim(spark, d)

    def pairs(self, spark, d) -> DataFrame:
        f1, f2 = (exact.key_frequencies(df, k, F.expr(c)) for df, k, c in zip(self.frames(spark, d), self.keys, self.cond))
        return exact.pair_frequencies(f1, f2)

    def truth(self, spark, d) -> DataFrame:
        return self.pairs(spark, d).agg(F.sum(F.col("f1_c") * F.col("f2_c")).cast("double").alias("truth"))

    def rows(self, spark, d):
        return [df.where(c).select(F.col(k).alias("v"), F.col(r).alias("rid")) for df, k, r, c in zip(self.frames(spark, d), self.keys, self.rids, self.cond)]

    def sql_pairs(self) -> str:
        return o.pairs("join", self.sql_[0], self.keys[0], self.sql_[1], self.keys[1], *self.cond)

    # correlated

    def corr(self, spark, d, ps, n=RUNS):
        return trials.correlated_trials(self.pairs(spark, d), ps, n, SEED, "f1_c", "f2_c")

    def corr_sql(self, ps, n=RUNS):
        h = o.bucket("v", "k0")
        sums = ", ".join(f"coalesce(sum(f1_c * f2_c) filter (h < {o.below(p)}), 0) n{i}" for i, p in enumerate(ps))
        cells = " union all ".join(f"select {N(p)} p, trial, n{i} n from w" for i, p in enumerate(ps))
        return f"(with r as materialized ({o.drawn(n, SEED, ['k0'])}), m as (select trial, f1_c, f2_c, {h} h from ({self.sql_pairs()}), r), w as (select trial, {sums} from m group by trial) {cells})"

    # Bernoulli

    def bern(self, spark, d, ps, n=RUNS):
        return trials.bernoulli_trials(*self.rows(spark, d), ps, n, SEED)

    def bern_sql(self, ps, n=RUNS):
        top = o.below(max(ps))

        def side(i):
            f = f"r{i + 1}"
            counts = ", ".join(f"count(*) filter (h < {o.below(p)}) {f}_{j}" for j, p in enumerate(ps))
            return f"(select trial, v, {counts} from (select trial, v, {o.bucket('rid', f)} h from (select {self.keys[i]} v, {self.rids[i]} rid from {self.sql_[i]} where {self.cond[i]}), (select * from {f}c)) where h < {top} group by 1, 2)"

        sums = ", ".join(f"sum(r1_{j} * r2_{j}) n{j}" for j in range(len(ps)))
        cells = " union all ".join(f"select {N(p)} p, trial, coalesce(n{j}, 0) n from (select t trial from range({n}) x(t)) left join w using (trial)" for j, p in enumerate(ps))
        return f"(with r1c as materialized ({o.drawn(n, SEED, ['r1'])}), r2c as materialized ({o.drawn(n, SEED, ['r2'])}), w as (select trial, {sums} from {side(0)} x join {side(1)} y using (trial, v) group by trial) {cells})"

    # thresholds: those whose expected samples have p times all rows

    def ftc(self, spark, d, ps, n=RUNS):
        p = self.pairs(spark, d)
        for i, (df, k) in enumerate(zip(self.frames(spark, d), self.keys)):
            p = p.crossJoin(F.broadcast(thresholds(exact.key_frequencies(df, k), ps, f"t{i}")))
        return trials.threshold_trials(p, {x: (F.col(f"t0_{j}"), F.col(f"t1_{j}")) for j, x in enumerate(ps)}, n, SEED, "f1_c", "f2_c")

    def ftc_sql(self, ps, n=RUNS):
        ks = ", ".join(o.thresholds(f"({o.freq(self.sql_[i], self.keys[i])})", ps, f"t{i}") for i in (0, 1))
        hit = lambda j: f"h * t0_{j} <= f1 * {PRIME} and h * t1_{j} <= f2 * {PRIME}"
        sums = ", ".join(f"coalesce(sum(f1_c * f2_c / least(1.0, cast(f1 as double) / t0_{j}, cast(f2 as double) / t1_{j})) filter ({hit(j)}), 0.0) n{j}" for j in range(len(ps)))
        cells = " union all ".join(f"select {N(x)} p, trial, n{j} n from w" for j, x in enumerate(ps))
        return f"(with r as materialized ({o.drawn(n, SEED, ['k0'])}), ks as (select * from {ks}), m as (select trial, f1, f2, f1_c, f2_c, ks.*, {o.bucket('v', 'k0')} h from ({self.sql_pairs()}), r, ks), w as (select trial, {sums} from m group by trial) {cells})"

    # sketches: as many atoms as p times the mean number of rows of the two tables

    def sign(self, spark, d, ps, n=RUNS, late=(), choices=None):
        """late: filters on attributes of the dimension table, each (attribute, low, high). choices: several such lists on
        the same attributes, told apart by a column case_; the tables are summed once for all."""
        fact, dim = self.frames(spark, d)
        sizes = [fact.count(), dim.count()]
        left = fact.groupBy(F.col(self.keys[0]).alias("v")).agg(F.count(F.lit(1)).alias("x")).where("v is not null")
        own = {f"y{i}": F.expr(a).cast("long") for i, (a, _, _) in enumerate((choices or [late])[0])}
        right = dim.select(F.col(self.keys[1]).alias("v"), *[c.alias(y) for y, c in own.items()]).dropna().groupBy("v", *own).agg(F.count(F.lit(1)).alias("x"))
        sides, cases = [(left, {"k0": "v"}), (right, {"k0": "v"} | {y: y for y in own})], []
        for choice in choices or [late]:
            cases.append([0, 1, *range(len(sides), len(sides) + len(choice))])
            sides += [(sketch.range_domain(spark, (lo, hi)).select(F.col("y").alias(f"y{i}"), F.lit(1).cast("long").alias("x")), {f"y{i}": f"y{i}"}) for i, (_, lo, hi) in enumerate(choice)]
        return trials.sketch_trials(sides, {p: sketch.atoms_for_budget(p, sizes) for p in ps}, n, SEED, cases if choices else None)

    def sign_sql(self, ps, n=RUNS, late=()):
        own = "".join(f", cast({a} as bigint) y{i}" for i, (a, _, _) in enumerate(late))
        left = f"(select {self.keys[0]} v, count(*) x from {self.sql_[0]} where {self.keys[0]} is not null group by 1)"
        right = f"(select {self.keys[1]} v{own}, count(*) x from {self.sql_[1]} where {self.keys[1]} is not null group by all)"
        ranges = [(f"(select y y{i}, 1 x from range({lo}, {hi + 1}) q(y))", {f"y{i}": f"y{i}"}) for i, (_, lo, hi) in enumerate(late)]
        values = {"k0": "v"} | {f"y{i}": f"y{i}" for i in range(len(late))}
        return o.sketch_trials([(left, {"k0": "v"}), (right, values), *ranges], ps, [f"select count(*) from {x}" for x in self.sql_], n, SEED)


def _t(name):
    return lambda spark, d: t(spark, d, name)


BASE = Pair(_t("orders"), _t("customer"))
REPLICATED = Pair(
    _t("orders"), lambda s, d: replicate_rows(t(s, d, "customer"), "c_custkey", COPIES).withColumn("row", F.col("c_custkey") * 1000 + F.col("copy")),
    dim_sql=f"(select c.*, copy, c_custkey * 1000 + copy row from customer c, lateral (select unnest(range(1, {o.bucket('c_custkey', COPIES)} % 101 + 1)) copy))", rids=("o_orderkey", "row"),
)
REPLICATED_ONE = Pair(
    _t("orders"), lambda s, d: replicate_rows(t(s, d, "customer"), "c_custkey", COPIES, 1, 100).withColumn("row", F.col("c_custkey") * 1000 + F.col("copy")),
    dim_sql=f"(select c.*, copy, c_custkey * 1000 + copy row from customer c, lateral (select unnest(range(1, {o.bucket('c_custkey', COPIES)} % 100 + 2)) copy))", rids=("o_orderkey", "row"),
)
PADDED = Pair(_t("orders"), lambda s, d: pad_unmatched_keys(t(s, d, "customer"), "c_custkey", step=PAD), dim_sql=f"(select c_custkey + pad * {PAD} c_custkey, c_nationkey, c_acctbal from customer, range(16) x(pad))")
NO_SKEW = Pair(lambda s, d: dedupe_keys(t(s, d, "orders"), "o_custkey", "o_orderkey"), _t("customer"), fact_sql="(select o_custkey, min(o_orderkey) o_orderkey from orders group by 1)")
HIGH = Pair(lambda s, d: hot_orders(s, d), _t("customer"), fact_sql=HOT_SQL)


def filtered(cond: str) -> Pair:
    return Pair(_t("orders"), _t("customer"), cond=("true", cond))


FACTORS = {"bern": (lambda: F.col("p") * F.col("p"), "(p * p)"), "corr": (lambda: F.col("p"), "p")}


def spreads(pair: Pair, ps, m: str, spark, d, late=(), runs=RUNS) -> DataFrame:
    """p, trials, mean, sd of one method."""
    if m == "sign":
        return trials.spread(pair.sign(spark, d, ps, runs, late), F.col("k"), "p", "k").drop("k")
    made = getattr(pair, m)(spark, d, ps, runs)
    return trials.spread_of_doubles(made, "p") if m == "ftc" else trials.spread(made, FACTORS[m][0](), "p")


def spreads_sql(pair: Pair, ps, m: str, late=(), runs=RUNS) -> str:
    if m == "sign":
        return f"select p, trials, mean, sd from ({o.spread('k', 'p, k', pair.sign_sql(ps, runs, late) + ' t')})"
    made = getattr(pair, f"{m}_sql")(ps, runs)
    return f"select p, count(*) trials, avg(n) mean, stddev_pop(n) sd from {made} t group by p" if m == "ftc" else o.spread(FACTORS[m][1], "p", f"{made} t")


ALL = ("bern", "ftc", "corr", "sign")


def errors(pair: Pair, ps, methods=ALL, late=(), runs=RUNS):
    """method, p, trials, mean and relative error of the methods on one workload, in both engines."""

    def run(spark, d):
        parts = [spreads(pair, ps, m, spark, d, late, runs).select(F.lit(m).alias("method"), "p", "trials", "mean", "sd") for m in methods]
        joined = report.relative_error(reduce(DataFrame.unionByName, parts).crossJoin(F.broadcast(pair.truth(spark, d))), F.col("truth"))
        return joined.select("method", "p", "trials", F.round(F.col("mean") / F.col("truth"), 6).alias("mean_ratio"), "relative_error")

    parts = " union all ".join(f"select '{m}' as \"method\", p, trials, mean, sd from ({spreads_sql(pair, ps, m, late, runs)})" for m in methods)
    truth = f"(select cast(sum(f1_c * f2_c) as double) truth from ({pair.sql_pairs()}))"
    return run, f"select method, p, trials, round(mean / truth, 6) mean_ratio, round(sd / truth, 6) relative_error from ({parts}), {truth}"


def put(name, both):
    QUERIES[name], ORACLES[name] = both


TEN = [0.01, 0.1]
put("rel_error_memory", errors(BASE, PS, ("corr",)))
put("w2_memory", errors(BASE, PS))
put("w3_replicated", errors(REPLICATED, PS))
put("w3_replicated_from_one", errors(REPLICATED_ONE, PS, ("bern", "corr")))
put("w4_padded", errors(PADDED, PS))
put("w5_no_skew", errors(NO_SKEW, PS))
put("w5_medium", errors(BASE, PS))
put("w5_high", errors(HIGH, PS))


def sweep(pairs: dict[float, tuple], ps=(0.01,)):
    """One workload under several filters: limit and the columns of `errors`."""
    made = {x: (errors(filtered(cond), list(ps), ALL[:3])[0], filtered(cond), errors(filtered(cond), list(ps), late=(late,))[1]) for x, (cond, late) in pairs.items()}

    def run(spark, d):
        parts = [f(spark, d).select(F.lit(float(x)).alias("limit_"), "*") for x, (f, _, _) in made.items()]
        truth = reduce(DataFrame.unionByName, [pair.truth(spark, d).select(F.lit(float(x)).alias("limit_"), "truth", F.lit(i).alias("case_")) for i, (x, (_, pair, _)) in enumerate(made.items())])
        signs = trials.spread(BASE.sign(spark, d, list(ps), choices=[(late,) for _, late in pairs.values()]), F.col("k"), "case_", "p", "k").join(F.broadcast(truth), "case_")
        signs = report.relative_error(signs.withColumn("method", F.lit("sign")), F.col("truth"))
        parts.append(signs.select("limit_", "method", "p", "trials", F.round(F.col("mean") / F.col("truth"), 6).alias("mean_ratio"), "relative_error"))
        return reduce(DataFrame.unionByName, parts)

    return run, " union all ".join(f"select {N(float(x))} limit_, * from ({sql})" for x, (_, _, sql) in made.items())


put("w6_nation_filter", sweep({x: (f"c_nationkey < {x}", ("c_nationkey", 0, x - 1)) for x in (1, 5, 10, 15, 20, 25)}))
put("w7_balance_filter", sweep({x: (f"c_acctbal < {x}", ("floor(c_acctbal / 100)", -10, x // 100 - 1)) for x in (0, 2000, 4000, 6000, 8000, 10000)}))

NATION, BALANCE = ("c_nationkey", 0, 12), ("floor(c_acctbal / 100)", -10, 49)
_cases = {"none": (BASE, ()), "nation": (filtered("c_nationkey < 13"), (NATION,)), "balance": (filtered("c_acctbal < 5000"), (BALANCE,))}


def sd_table(cases, p=0.01):
    """Standard deviations of sketches of the budget that p gives."""

    def run(spark, d):
        return reduce(DataFrame.unionByName, [spreads(pair, [p], "sign", spark, d, late).select(F.lit(name).alias("case_"), "trials", F.round("sd", 3).alias("sd")) for name, (pair, late) in cases.items()])

    return run, " union all ".join(f"select '{name}' case_, trials, round(sd, 3) sd from ({spreads_sql(pair, [p], 'sign', late)})" for name, (pair, late) in cases.items())


put("sketch_sd_table", sd_table({"none": _cases["none"], "nation": _cases["nation"]}, 0.005))
put("w8_sketch_sd", sd_table(_cases))
# Both filters at once: signs of two filter attributes in one sketch.
put("w9_two_filters", errors(filtered("c_nationkey < 13 and c_acctbal < 5000"), [0.01], late=(NATION, BALANCE)))


# Histograms, bias, agreement, q-error


def histogram(pair, p, width):
    """Estimates by bins, all methods."""
    factors = {"bern": p * p, "corr": p, "ftc": 1.0, "sign": None}

    def run(spark, d):
        out = []
        for m, factor in factors.items():
            made = getattr(pair, m)(spark, d, [p])
            out.append(report.estimate_histogram(made, F.col("k") if factor is None else F.lit(factor), width).select(F.lit(m).alias("method"), "*"))
        return reduce(DataFrame.unionByName, out)

    return run, " union all ".join(f"select '{m}' as \"method\", cast(floor(cast(n as double) / {'k' if f is None else N(f)} / {N(float(width))}) as bigint) * {int(width)} lower, count(*) estimates from {getattr(pair, f'{m}_sql')([p])} t group by 2" for m, f in factors.items())


put("w1_histogram", histogram(BASE, 0.01, 2500))
put("estimate_histogram", histogram(NO_SKEW, 0.05, 500))


@twin(f"select method, p, trials, round(mean / truth - 1, 6) bias, round(sd / sqrt(trials) / truth, 6) standard_error from (select 'corr' as \"method\", * from ({o.spread('p', 'p', BASE.corr_sql(TEN) + ' t')}) union all select 'bern', * from ({o.spread('(p * p)', 'p', BASE.bern_sql(TEN) + ' t')})), (select cast(sum(f1_c * f2_c) as double) truth from ({BASE.sql_pairs()}))")
def bias_report(spark, d):
    a = trials.spread(BASE.corr(spark, d, TEN), F.col("p"), "p").select(F.lit("corr").alias("method"), "*")
    b = trials.spread(BASE.bern(spark, d, TEN), F.col("p") * F.col("p"), "p").select(F.lit("bern").alias("method"), "*")
    out = report.bias_report(a.unionByName(b).crossJoin(F.broadcast(BASE.truth(spark, d))), F.col("truth"))
    return out.select("method", "p", "trials", "bias", "standard_error")


@twin(f"""with m as (select {o.MOMENTS} from ({o.pairs()})), s as (select 'corr' as "method", p, sd from ({o.spread('p', 'p', BASE.corr_sql(TEN) + ' t')}) union all select 'bern', p, sd from ({o.spread('(p * p)', 'p', BASE.bern_sql(TEN) + ' t')})),
q as (select method, p, sd, case method when 'corr' then (1 / p - 1) * c else (1 / p - 1) * (1 / p - 1) * j + (1 / p - 1) * e + (1 / p - 1) * d end v, j from s, m)
select method, p, round(sqrt(v) / j, 6) predicted, round(sd / j, 6) observed from q""")
def variance_agreement(spark, d):
    """Predicted beside observed relative errors."""
    m = var.moments(BASE.pairs(spark, d))
    a = trials.spread(BASE.corr(spark, d, TEN), F.col("p"), "p").select(F.lit("corr").alias("method"), "p", "sd")
    b = trials.spread(BASE.bern(spark, d, TEN), F.col("p") * F.col("p"), "p").select(F.lit("bern").alias("method"), "p", "sd")
    w = 1 / F.col("p") - 1
    v = F.when(F.col("method") == "corr", w * F.col("c")).otherwise(w * w * F.col("j") + w * F.col("e") + w * F.col("d"))
    return a.unionByName(b).crossJoin(F.broadcast(m)).select("method", "p", F.round(F.sqrt(v) / F.col("j"), 6).alias("predicted"), F.round(F.col("sd") / F.col("j"), 6).alias("observed"))


@twin(f"select p, count(*) filter (n = 0) empty, round(max(q), 6) worst, round(avg(q), 6) average from (select p, n, case when n > 0 then greatest(n / p / truth, truth / (n / p)) end q from {BASE.corr_sql(TEN)} t, (select cast(sum(f1_c * f2_c) as double) truth from ({BASE.sql_pairs()}))) group by p")
def q_error(spark, d):
    made = BASE.corr(spark, d, TEN).crossJoin(F.broadcast(BASE.truth(spark, d)))
    q = report.q_error(F.col("n") / F.col("p"), F.col("truth"))
    return made.withColumn("q", q).groupBy("p").agg(F.count_if(F.col("n") == 0).alias("empty"), F.round(F.max("q"), 6).alias("worst"), F.round(F.avg("q"), 6).alias("average"))


@twin(" union all ".join(f"select '{n}' table_name, {N(p)} p, round({N(p)} * count(*), 6) expected, count(*) filter ({o.kept(k, H['k0'], p)}) realised from {n}" for n, k in (("orders", "o_custkey"), ("customer", "c_custkey")) for p in TEN))
def sample_sizes(spark, d):
    out = None
    for n, k in (("orders", "o_custkey"), ("customer", "c_custkey")):
        for p in TEN:
            hit = correlated.inclusion_condition(TWO.columns(n), p, H)
            one = t(spark, d, n).agg(F.count(F.lit(1)).alias("all"), F.count_if(hit).alias("realised")).select(F.lit(n).alias("table_name"), F.lit(p).alias("p"), F.round(F.lit(p) * F.col("all"), 6).alias("expected"), "realised")
            out = one if out is None else out.unionByName(one)
    return out


# Three tables


def graph_trials(spark, d, graph, plans, n, filters=None):
    """Correlated trials of any join graph: key vectors of the join meet every redraw of its classes' hashes.
    plans: the tables' probabilities for each p."""
    classes, qs = graph.class_names(), {x: class_probabilities(graph, p) for x, p in plans.items()}
    vectors = correlated.key_vectors(graph, {x: t(spark, d, x) for x in graph.tables}, filters).withColumn("n", F.col("n").cast("long"))
    met = trials.dealt(vectors, *classes).crossJoin(F.broadcast(drawn(spark, n, SEED, [f"h{k}" for k in classes]))).select("trial", "n", *[drawn_hash(f"h{k}").bucket(F.col(k)).alias(f"b_{k}") for k in classes])
    hit = lambda q: reduce(lambda a, b: a & b, [F.col(f"b_{k}") < o.below(q[k]) for k in classes])
    wide = met.where(hit(qs[max(qs)])).groupBy("trial").agg(*[F.sum(F.when(hit(q), F.col("n")).otherwise(0)).alias(f"n{i}") for i, q in enumerate(qs.values())])
    return trials.long_form(wide, spark, n, {f"n{i}": x for i, x in enumerate(plans)})


def graph_sql(graph, plans, n, cond="true"):
    classes, qs = graph.class_names(), {x: class_probabilities(graph, p) for x, p in plans.items()}
    first = {}
    for a, k in graph.classes().items():
        first.setdefault(k, a)
    cols, on = ", ".join(f"{a} v_{k}" for k, a in first.items()), " and ".join(f"{a} = {b}" for a, b in graph.edges)
    hit = lambda q: " and ".join(f"b_{k} < {o.below(q[k])}" for k in classes)
    met = f"(select trial, n, {', '.join(o.bucket(f'v_{k}', f'h{k}') + f' b_{k}' for k in classes)} from v, r)"
    sums = ", ".join(f"coalesce(sum(n) filter ({hit(q)}), 0) n{i}" for i, q in enumerate(qs.values()))
    cells = " union all ".join(f"select {N(x)} p, trial, coalesce(n{i}, 0) n from (select t trial from range({n}) x(t)) left join w using (trial)" for i, x in enumerate(plans))
    return f"(with r as materialized ({o.drawn(n, SEED, [f'h{k}' for k in classes])}), v as materialized (select {cols}, count(*) n from {', '.join(graph.tables)} where {on} and {cond} group by all), w as materialized (select trial, {sums} from {met} where {hit(qs[max(qs)])} group by trial) {cells})"


STAR_RIDS = {"lineitem": LINE_SQL, "part": "p_partkey", "supplier": "s_suppkey"}
CHAIN_RIDS = {"customer": "c_custkey", "orders": "o_orderkey", "lineitem": LINE_SQL}


def graph_bernoulli(spark, d, graph, plans, n, filters=None):
    """Bernoulli trials of any join graph. The samples' join is the part of the tables' join whose rows are all sampled, so
    the tables are joined once, to row ids, and those meet every redraw."""
    joined, seen = None, []
    for i, x in enumerate(graph.tables):
        rid = line_key() if x == "lineitem" else F.col({**STAR_RIDS, **CHAIN_RIDS}[x])
        rows = t(spark, d, x).where((filters or {}).get(x, "true")).select(*[F.col(c[0]).alias(k) for k, c in graph.columns(x).items()], rid.alias(f"r{i}"))
        joined = rows if joined is None else joined.join(rows, [k for k in graph.columns(x) if k in seen])
        seen += [k for k in graph.columns(x) if k not in seen]
    return trials.joined_trials(joined.drop(*seen), {x: [p[y] for y in graph.tables] for x, p in plans.items()}, n, SEED)


def graph_bernoulli_sql(graph, plans, n, cond="true", on_table=None):
    draws, rel = [], []
    for i, x in enumerate(graph.tables):
        draws.append(f"c{i} as materialized ({o.drawn(n, SEED, [f'r{i}'])})")
        keys = {k: c[0] for k, c in graph.columns(x).items()}
        counts = ", ".join(f"count(*) filter (h < {o.below(p[x])}) n{j}" for j, p in enumerate(plans.values()))
        where = cond if x == on_table else "true"
        rel.append(f"(select trial, {', '.join(f'{c} v_{k}' for k, c in keys.items())}, {counts} from (select *, {o.bucket('rid', f'r{i}')} h from (select *, {({**STAR_RIDS, **CHAIN_RIDS})[x]} rid from {x} where {where}), c{i}) where h < {o.below(plans[max(plans)][x])} group by all) g{i}")
    joined, seen = rel[0], set(graph.columns(graph.tables[0]))
    for i, x in enumerate(graph.tables[1:], 1):
        shared = [k for k in graph.columns(x) if k in seen]
        seen |= set(graph.columns(x))
        joined = f"{joined} join {rel[i]} using (trial, {', '.join(f'v_{k}' for k in shared)})"
    sums = ", ".join(f"sum({' * '.join(f'g{i}.n{j}' for i in range(len(graph.tables)))}) n{j}" for j in range(len(plans)))
    cells = " union all ".join(f"select {N(x)} p, trial, coalesce(n{j}, 0) n from (select t trial from range({n}) x(t)) left join w using (trial)" for j, x in enumerate(plans))
    return f"(with {', '.join(draws)}, w as materialized (select trial, {sums} from {joined} group by trial) {cells})"


def graph_sketch(spark, d, graph, ps, n, lates=()):
    """Sketches of any join graph, a sign family a class. lates: (table, attribute, low, high) of a filter each, all on one
    attribute, told apart by a column case_; the tables are summed once for all."""
    sides, sizes = [], []
    for x in graph.tables:
        df, own = t(spark, d, x), {k: F.col(c[0]) for k, c in graph.columns(x).items()}
        sizes.append(df.count())
        if lates and lates[0][0] == x:
            own["y0"] = F.expr(lates[0][1]).cast("long")
        sides.append((df.select(*[c.alias(f) for f, c in own.items()]).dropna().groupBy(*own).agg(F.count(F.lit(1)).alias("x")), {f: f for f in own}))
    cases = [[*range(len(graph.tables)), len(graph.tables) + i] for i in range(len(lates))] or [list(range(len(graph.tables)))]
    sides += [(sketch.range_domain(spark, late[2:]).select(F.col("y").alias("y0"), F.lit(1).cast("long").alias("x")), {"y0": "y0"}) for late in lates]
    return trials.sketch_trials(sides, {p: sketch.atoms_for_budget(p, sizes) for p in ps}, n, SEED, cases)


def graph_sketch_sql(graph, ps, n, late=None):
    sides = []
    for x in graph.tables:
        own = {k: c[0] for k, c in graph.columns(x).items()} | ({"y0": f"cast({late[1]} as bigint)"} if late and late[0] == x else {})
        sides.append((f"(select {', '.join(f'{c} f_{f}' for f, c in own.items())}, count(*) x from {x} group by all)", {f: f"f_{f}" for f in own}))
    if late:
        sides.append((f"(select y f_y0, 1 x from range({late[2]}, {late[3] + 1}) q(y))", {"y0": "f_y0"}))
    return o.sketch_trials(sides, ps, [f"select count(*) from {x}" for x in graph.tables], n, SEED)


def graph_errors(graph, anchor, ps, sketched, filter_=None, late=None, runs=RUNS, signs=True):
    """method, p, trials, mean and relative error of Bernoulli, correlated and sketch estimates of a join of several
    tables, p that of the anchor's sample. sketched: the p whose budgets sketches get. filter_: (table, condition). signs: whether the frame has sketches, too."""
    plans = {x: plan_probabilities(graph, anchor, x) for x in ps}
    filters, cond = ({filter_[0]: filter_[1]}, filter_[1]) if filter_ else (None, "true")
    scale = lambda p: reduce(lambda a, b: a * b, [p[x] for x in graph.tables], 1.0)
    factors = {"bern": {x: scale(p) for x, p in plans.items()}, "corr": {x: inclusion_probability(graph, p) for x, p in plans.items()}}

    def run(spark, d):
        truth = exact.exact_join_size(graph, {x: t(spark, d, x) for x in graph.tables}, filters).select(F.col("join_size").cast("double").alias("truth"))
        parts = []
        for m, f in (("bern", graph_bernoulli), ("corr", graph_trials)):
            factor = reduce(lambda out, x: F.when(F.col("p") == x, F.lit(factors[m][x])).otherwise(out), ps, F.lit(1.0))
            made = f(spark, d, graph, plans, runs, filters).withColumn("k", factor)
            parts.append(trials.spread(made, F.col("k"), "p", "k").select(F.lit(m).alias("method"), "p", "trials", "mean", "sd"))
        if signs:
            parts.append(trials.spread(graph_sketch(spark, d, graph, sketched, runs, [late] if late else []), F.col("k"), "p", "k").select(F.lit("sign").alias("method"), "p", "trials", "mean", "sd"))
        both = reduce(DataFrame.unionByName, parts).crossJoin(F.broadcast(truth))
        return both.select("method", "p", "trials", F.round(F.col("mean") / F.col("truth"), 6).alias("mean_ratio"), F.round(F.col("sd") / F.col("truth"), 6).alias("relative_error"))

    parts = []
    for m, made in (("bern", graph_bernoulli_sql(graph, plans, runs, cond, filter_[0] if filter_ else None)), ("corr", graph_sql(graph, plans, runs, cond))):
        factor = f"case p {' '.join(f'when {N(x)} then {N(factors[m][x])}' for x in ps)} end"
        parts.append(f"select '{m}' as \"method\", p, trials, mean, sd from ({o.spread('k', 'p, k', f'(select *, {factor} k from {made}) t')})")
    parts.append(f"select 'sign', p, trials, mean, sd from ({o.spread('k', 'p, k', graph_sketch_sql(graph, sketched, runs, late) + ' t')})")
    on = " and ".join(f"{a} = {b}" for a, b in graph.edges)
    return run, f"select method, p, trials, round(mean / truth, 6) mean_ratio, round(sd / truth, 6) relative_error from ({' union all '.join(parts)}), (select cast(count(*) as double) truth from {', '.join(graph.tables)} where {on} and {cond})"


put("w10_star3", graph_errors(STAR, "lineitem", PS, PS[:4]))
put("w10_chain3", graph_errors(CHAIN, "orders", PS, PS[:4]))


def limits(graph, anchor, p, table, attribute, values):
    """Errors of a join of several tables under attribute <= x, for several x."""
    make = lambda x, signs: graph_errors(graph, anchor, [p], [p], (table, f"{attribute} <= {x}"), (table, attribute, 1, x), signs=signs)

    def run(spark, d):
        parts = [make(x, False)[0](spark, d).select(F.lit(float(x)).alias("limit_"), "*") for x in values]
        size = lambda x: exact.exact_join_size(graph, {y: t(spark, d, y) for y in graph.tables}, {table: f"{attribute} <= {x}"})
        truth = reduce(DataFrame.unionByName, [size(x).select(F.lit(float(x)).alias("limit_"), F.col("join_size").cast("double").alias("truth"), F.lit(i).alias("case_")) for i, x in enumerate(values)])
        signs = trials.spread(graph_sketch(spark, d, graph, [p], RUNS, [(table, attribute, 1, x) for x in values]), F.col("k"), "case_", "p", "k").join(F.broadcast(truth), "case_")
        parts.append(signs.select("limit_", F.lit("sign").alias("method"), "p", "trials", F.round(F.col("mean") / F.col("truth"), 6).alias("mean_ratio"), F.round(F.col("sd") / F.col("truth"), 6).alias("relative_error")))
        return reduce(DataFrame.unionByName, parts)

    return run, " union all ".join(f"select {N(float(x))} limit_, * from ({make(x, True)[1]})" for x in values)


put("w11_star3_filtered", limits(STAR, "lineitem", 0.005, "part", "p_size", (2, 5, 10, 20, 35, 50)))


# One pass for many filters, self-joins, heavy values, other keys

_P = {"orders": 0.2, "customer": 0.2}


@twin(f"select c_nationkey, n sample_join, {N(0.2)} p_inc, cast(n as double) / {N(0.2)} estimate from (select c_nationkey, count(*) n from {sample_sql(TWO, 'orders', _P)} x join {sample_sql(TWO, 'customer', _P)} y on x.o_custkey = y.c_custkey group by 1)")
def w12_per_city(spark, d):
    """The same question for every value of an attribute, from one pair of samples in one query."""
    return correlated.estimate_correlated(TWO, samples(spark, d, TWO, _P), _P, group_by={"customer": ("c_nationkey",)})


def self_pair(fact, sql):
    return Pair(fact, fact, fact_sql=sql, dim_sql=sql, keys=("o_custkey", "o_custkey"), rids=("o_orderkey", "o_orderkey"))


def labelled(parts):
    def run(spark, d):
        out = None
        for name, (f, _) in parts.items():
            one = f(spark, d).select(F.lit(name).alias("case_"), "*")
            out = one if out is None else out.unionByName(one)
        return out

    return run, " union all ".join(f"select '{name}' case_, * from ({s})" for name, (_, s) in parts.items())


put("w14_self_join", labelled({"medium": errors(self_pair(_t("orders"), "orders"), TEN, ("ftc", "corr")), "high": errors(self_pair(lambda s, d: hot_orders(s, d), HOT_SQL), TEN, ("ftc", "corr"))}))

_top = f"(select v from ({o.freq(HOT_SQL, 'o_custkey')}) order by f desc, v limit {M})"


@twin(f"""with p as materialized ({HIGH.sql_pairs()}), h as (select coalesce(sum(f1 * f2) filter (v in (select v from {_top})), 0) heavy, cast(sum(f1 * f2) as double) truth from p),
r as materialized ({o.drawn(RUNS, SEED, ['k0'])}), w as (select trial, sum(f1 * f2) n, sum(f1 * f2) filter (v not in (select v from {_top})) l from p, r where {o.bucket('v', 'k0')} < {o.below(0.1)} group by 1),
g as (select x.t trial, coalesce(n, 0) n, coalesce(l, 0) l from range({RUNS}) x(t) left join w on w.trial = x.t)
select 'plain' case_, round(sd / truth, 6) relative_error from ({o.spread(N(0.1), relation='g')}), h union all select 'heavy apart', round(sd / truth, 6) from ({o.spread(N(0.1), relation='(select trial, l n from g) t')}), h""")
def w15_heavy(spark, d):
    """High skew with and without the frequent values handled apart; their exact part has no variance."""
    p = HIGH.pairs(spark, d)
    top = exact.key_frequencies(hot_orders(spark, d), "o_custkey").orderBy(F.desc("f"), "v").limit(M).select("v")
    truth = HIGH.truth(spark, d)
    light = p.join(F.broadcast(top), "v", "left_anti")
    out = None
    for name, part in (("plain", p), ("heavy apart", light)):
        s = trials.spread(trials.correlated_trials(part, [0.1], RUNS, SEED), F.lit(0.1)).crossJoin(F.broadcast(truth))
        one = s.select(F.lit(name).alias("case_"), F.round(F.col("sd") / F.col("truth"), 6).alias("relative_error"))
        out = one if out is None else out.unionByName(one)
    return out


def generic(graph_edge, p, filters, names, where):
    """A correlated estimate on other tables, with the true size beside it."""
    g = JoinGraph.of(graph_edge)
    a, b = g.tables
    probs = {a: p, b: p}

    def run(spark, d):
        tabs = {x: t(spark, d, names[x]) for x in (a, b)}
        s = {x: correlated.correlated_sample(df, g, x, p, H) for x, df in tabs.items()}
        est = correlated.estimate_correlated(g, s, probs, filters).select("sample_join", "estimate")
        return est.crossJoin(F.broadcast(exact.exact_join_size(g, tabs, filters)))

    rel = {x: sample_sql(g, x, probs, names[x]) for x in (a, b)}
    return run, f"select n sample_join, cast(n as double) / {N(p)} estimate, (select n from ({join_sql(g, names, where)})) join_size from ({join_sql(g, rel, where)})"


put("w16_documents_labels", generic("documents.doc_id = labels.doc_id", 0.5, {"documents": "lang = 'en'", "labels": "quality = 1 and toxic = 0"}, {"documents": "documents", "labels": "labels"}, "lang = 'en' and quality = 1 and toxic = 0"))
put("w16_conversations", generic("x.conv_id = y.conv_id", 0.5, {"x": "role = 'user'"}, {"x": "conversations", "y": "conversations"}, "x.role = 'user'"))
put("w16_event_props", generic("events.user_id = customer.c_custkey", 0.5, {"events": "cast(get_json_object(props, '$.k') as int) < 50"}, {"events": "events", "customer": "customer"}, "cast(json_extract_string(props, '$.k') as int) < 50"))


_host = "regexp_extract(url, '://([^/:?#]+)', 1)"
_hkey = f"cast(('0x' || substr(md5({_host}), 1, 7)) as bigint)"


@twin(f"with p as (select {_host} host, {_hkey} k from pages), s as (select host, k, count(*) c from p group by all) select cast(sum(c * c) filter ({o.kept('k', H['k0'], 0.5)}) as bigint) sample_join, cast(sum(c * c) filter ({o.kept('k', H['k0'], 0.5)}) as double) / {N(0.5)} estimate, cast(sum(c * c) as bigint) join_size from s")
def w16_page_hosts(spark, d):
    """A text key, joined by its own value: pages of the same host. Only inclusion goes by the folded key."""
    g, h = JoinGraph.of("x.host = y.host"), {"k0": FoldedHash(H["k0"])}
    pages = t(spark, d, "pages").select(F.regexp_extract("url", "://([^/:?#]+)", 1).alias("host"))
    s = correlated.correlated_sample(pages, g, "x", 0.5, h)
    est = correlated.estimate_correlated(g, {"x": s, "y": s}, {"x": 0.5, "y": 0.5}).select("sample_join", "estimate")
    return est.crossJoin(F.broadcast(exact.exact_join_size(g, {"x": pages, "y": pages})))


@twin(f"""with s as (select * from {sample_sql(TWO, 'orders', _P)}), c as (select c_custkey v, count(*) n from {sample_sql(TWO, 'customer', _P)} group by 1),
m as (select cast(date_trunc('month', o_orderdate) as date) as "month", sum(n) n from s join c on o_custkey = v group by 1)
select "month", cast(n as bigint) in_month, cast(cast(sum(n) over (order by "month") as double) / {N(0.2)} as double) estimate_so_far from m""")
def w_running_estimate(spark, d):
    """The estimate as data arrives, by month of order."""
    s = samples(spark, d, TWO, _P)
    c = s["customer"].groupBy(F.col("c_custkey").alias("v")).agg(F.count(F.lit(1)).alias("n"))
    by = s["orders"].join(c, F.col("o_custkey") == F.col("v")).groupBy(F.trunc(F.col("o_orderdate").cast("date"), "month").alias("month")).agg(F.sum("n").alias("n"))
    so_far = F.sum("n").over(Window.orderBy("month").rowsBetween(Window.unboundedPreceding, 0))
    return by.select("month", F.col("n").alias("in_month"), (so_far.cast("double") / 0.2).alias("estimate_so_far"))


@twin(f"select n join_size, {N(0.3)} p, cast(s as double) / {N(0.3)} estimate from (select count(*) n from events join customer on user_id = c_custkey), (select count(*) s from (select * from events where {o.kept('user_id', H['k0'], 0.3)}) join customer on user_id = c_custkey)")
def w13_stream_parity(spark, d):
    """A stream of events, sampled as it arrives, against the customers: the same rows as the batch sample."""
    from ..streaming.streams import stream_estimate

    return stream_estimate(spark, f"{d}/events.parquet", t(spark, d, "customer"), 0.3, H)


@twin("""with s as (select (select count(*) from customer join orders on c_custkey = o_custkey where c_nationkey = 1) co, (select count(*) from orders join lineitem on o_orderkey = l_orderkey) ol)
select case when co <= ol then 'customer & orders' else 'lineitem & orders' end tables from s union all select case when co <= ol then 'customer & orders & lineitem' else 'lineitem & orders & customer' end from s""")
def advise_join_order(spark, d):
    from .advice import advise

    p = plan_probabilities(CHAIN, "orders", 0.04)
    steps = advise(CHAIN, samples(spark, d, CHAIN, p), p, {"customer": "c_nationkey = 1"})
    return spark.createDataFrame([(" & ".join(x.tables),) for x in steps], "tables string")
