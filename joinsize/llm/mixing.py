"""Mixing sources to target weights.

The words of a source, document after document in the order of a hash, are cut into blocks of fixed length. A mixture
has a number of block draws per source that meets the source's target, and is dealt into output shards of equal size.
First comes the table of shards: how many blocks each shard takes of each source. It is a multinomial draw given the
totals: all draws, source after source, change places by a pseudorandom permutation, and every shard takes the next
`shard_blocks` of them. A source's draws are then numbered shard after shard; number i stands for the block that the
source's own pseudorandom permutation has at i modulo the number of its blocks, so a source that is drawn more than once
goes round whole before any block repeats. Draws meet blocks in a join by index. All else is made from these rows.

Targets share the size of all sources by weight. No target is above `most` times its source's size; what is above is
shared among the others by weight until none is above.

Null text has size 0; null sources are one source, last in order; a null id is ordered as an empty text; repeated rows
are documents of their own. Built-in functions only. A source may hold any share of the rows, and there may be any
number of sources: places and sums over an order are added up from ranges of it, and draws are made in chunks. A source,
or a mixture, of 2 ** 38 blocks or more raises an error.
"""

from __future__ import annotations

import random
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import WORD_PATTERN, settle

#: Numbers of a permutation's rounds stay below this prime; its indices below MOST_BLOCKS, so that products fit a long.
PRIME = 2147483647
MOST_BLOCKS = 1 << 38
_rnd = random.Random(20240101)
#: What a seed is multiplied by, and what is added, for the two numbers of each round.
KEYS = [[(_rnd.randrange(1, PRIME), _rnd.randrange(PRIME)) for _ in range(2)] for _ in range(12)]
#: Draws to a row of their table before they are listed, and shards to a range of them.
CHUNK = 1 << 14


@dataclass(frozen=True)
class Mixture:
    weights: tuple[int, ...] = (5, 2, 1)
    most: int = 3
    block_words: int = 128
    shard_blocks: int = 512
    rows_per_bucket: int = 20_000
    seed: int = 1


def word_count(text: Column) -> Column:
    return F.coalesce(F.regexp_count(text, F.lit(WORD_PATTERN)), F.lit(0)).cast("long")


def seed_of(rule: Mixture, source: Column) -> Column:
    """28 bits for each source."""
    name = F.concat(F.lit(f"{rule.seed}:"), F.coalesce(F.concat(F.lit("s"), source), F.lit("n")))
    return F.conv(F.substring(F.md5(name.cast("binary")), 1, 7), 16, 10).cast("long")


def keys_of(seed: Column) -> Column:
    """Two numbers below 2 ** 30 for each round of a permutation."""
    number = lambda key: (seed * key[0] + key[1]) % PRIME % (1 << 30)
    return F.array(*[F.struct(number(one).alias("one"), number(two).alias("two")) for one, two in KEYS])


def permuted(df: DataFrame, index: str, n: str, keys: str, out: str) -> DataFrame:
    """df with `out`, where a permutation of 0 .. n - 1 that belongs to the keys has the index.

    Each round is a Feistel step on the indices below the largest power of two in n, whose low bits choose what the high
    bits are changed by before both change places; then the circle of n indices turns by about half, which brings in those
    left out. Both are one-to-one."""
    # The check is part of the first index, which all else is made of.
    sure = F.when(F.col(n) < MOST_BLOCKS, F.col(index)).otherwise(F.raise_error(F.lit("raise block_words: 2 ** 38 blocks are too many")).cast("long"))
    bits = F.expr(f"length(bin({n})) - 1")
    df = df.withColumns({"__x": sure, "__low": F.floor(bits / 2).cast("int"), "__high": (bits - F.floor(bits / 2)).cast("int"), "__third": F.expr(f"{n} div 3")})
    df = df.withColumns({"__lows": F.expr("shiftleft(1L, __low) - 1L"), "__highs": F.expr("shiftleft(1L, __high) - 1L"), "__power": F.expr("shiftleft(1L, __low + __high)")})
    low = "(x & __lows)"
    step = f"shiftleft({low}, __high) | (shiftright(x, __low) ^ (({low} + k.one) * ({low} + k.two) % {PRIME}L & __highs))"
    turned = F.expr(f"aggregate({keys}, __x, (x, k) -> (if(x < __power, {step}, x) + __third + k.one % (__third + 1L)) % {n})")
    return df.withColumn(out, turned).drop("__x", "__low", "__high", "__third", "__lows", "__highs", "__power")


def before(df: DataFrame, order: list[Column], **values: str) -> DataFrame:
    """df with sums of values over the rows before each in an order without ties. Ranges of the order are tasks."""
    # A range is known by the rows that it was dealt to, so they are written before they are read twice.
    dealt = settle(df.repartitionByRange(*order).withColumn("__range", F.spark_partition_id()))
    ahead = Window.orderBy("__range").rowsBetween(Window.unboundedPreceding, -1)
    sums = dealt.groupBy("__range").agg(*[F.sum(v).alias(f"__{k}") for k, v in values.items()])
    bases = sums.select(F.col("__range").alias("__of"), *[F.coalesce(F.sum(f"__{k}").over(ahead), F.lit(0)).alias(f"__{k}") for k in values])
    inside = Window.partitionBy("__range").orderBy(*order).rowsBetween(Window.unboundedPreceding, -1)
    local = dealt.withColumns({k: F.coalesce(F.sum(v).over(inside), F.lit(0)) for k, v in values.items()})
    joined = local.join(bases, F.col("__range") == F.col("__of")).withColumns({k: F.col(k) + F.col(f"__{k}") for k in values})
    return joined.drop("__range", "__of", *[f"__{k}" for k in values])


def targets(sizes: DataFrame, rule: Mixture = Mixture()) -> DataFrame:
    """source, source_size, weight, target and the draws it takes: n_blocks, rounds, rest, draws. One row a source.

    Sources in the order of size by weight reach the limit first, so running sums tell which do."""
    ranked = before(sizes.withColumn("one", F.lit(1).cast("long")), [F.col("source").asc_nulls_last()], rank="one")
    ranked = ranked.withColumn("weight", F.get(F.array(*[F.lit(w) for w in rule.weights]), (F.col("rank") % len(rule.weights)).cast("int")).cast("long")).select("source", "source_size", "weight")
    ranked = before(ranked, [F.col("source_size") / F.col("weight"), F.col("source").asc_nulls_last()], below="source_size", lighter="weight")
    total, weights = (x or 0 for x in sizes.agg(F.sum("source_size")).first() + ranked.agg(F.sum("weight")).first())
    limit = F.col("source_size") * rule.most
    full = F.col("weight") * (F.lit(total) - rule.most * F.col("below")) > limit * (F.lit(weights) - F.col("lighter"))
    ranked = settle(ranked.withColumn("full", full))
    free = F.when(~F.col("full"), F.col("weight"))
    filled, rest_weight = ranked.agg(F.coalesce(F.sum(F.when(F.col("full"), F.col("source_size"))), F.lit(0)), F.coalesce(F.sum(free), F.lit(0))).first()
    target = F.when(F.col("full"), limit.cast("double")).otherwise((F.col("weight") * (total - rule.most * filled)).cast("double") / F.lit(rest_weight or 1))
    out = ranked.withColumn("target", target).select("source", "source_size", "weight", "target")
    blocks = F.ceil(F.col("source_size") / rule.block_words).cast("long")
    rounds = F.when(F.col("source_size") > 0, F.floor(F.col("target") / F.col("source_size"))).otherwise(0).cast("long")
    out = out.withColumns({"n_blocks": blocks, "rounds": rounds})
    rest = F.least(F.round((F.col("target") - F.col("rounds") * F.col("source_size")) / rule.block_words).cast("long"), F.col("n_blocks"))
    return out.withColumn("rest", rest).withColumn("draws", F.col("rounds") * F.col("n_blocks") + F.col("rest"))


def place(docs: DataFrame, rule: Mixture = Mixture(), id_col: str = "doc_id", text_col: str = "text", source_col: str = "source", *keep: str) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Documents with size and start, their place in the order of their source's words; the sources with targets; and the
    documents by row, with the columns to keep. Texts take no part in the ordering."""
    key = F.md5(F.coalesce(F.col(id_col).cast("string"), F.lit("")).cast("binary"))
    by_row = settle(docs.select(F.col(id_col).alias("doc_id"), F.col(source_col).cast("string").alias("source"), word_count(F.col(text_col)).alias("size"), key.alias("key"), *[F.col(k) for k in keep], F.monotonically_increasing_id().alias("row")))
    sized = by_row.select("doc_id", "source", "size", "key", "row")
    n = sized.count()
    buckets = max(16, -(-n // rule.rows_per_bucket))
    # Buckets are ranges of the order, so the sums of whole buckets and of the rows in one add up to places in it.
    sized = sized.withColumn("bucket", F.floor(F.conv(F.substring("key", 1, 8), 16, 10).cast("long") * buckets / F.lit(1 << 32)).cast("int"))
    filled = sized.groupBy("source", "bucket").agg(F.sum("size").alias("in_bucket"))
    sources = settle(targets(settle(filled.groupBy("source").agg(F.sum("in_bucket").alias("source_size"))), rule))
    ahead = Window.partitionBy("source").orderBy("bucket").rowsBetween(Window.unboundedPreceding, -1)
    bases = filled.select("source", "bucket", F.coalesce(F.sum("in_bucket").over(ahead), F.lit(0)).alias("base"))
    limits = sources.select(F.col("source").alias("s"), "source_size", "target")
    bases = bases.join(limits, F.col("source").eqNullSafe(F.col("s"))).drop("s")
    inside = Window.partitionBy("source", "bucket").orderBy("key", F.col("doc_id").asc_nulls_first(), "size", "row").rowsBetween(Window.unboundedPreceding, -1)
    local = sized.withColumn("inside", F.coalesce(F.sum("size").over(inside), F.lit(0))).withColumnRenamed("source", "s").withColumnRenamed("bucket", "b")
    placed = local.join(bases, F.col("s").eqNullSafe(F.col("source")) & (F.col("b") == F.col("bucket"))).withColumn("start", F.col("base") + F.col("inside"))
    return placed.select("doc_id", "source", "size", "row", "start", "source_size", "target"), sources, by_row


def tasks(df: DataFrame) -> int:
    """A number of partitions to name: those without one are put together again where rows are few, but rows grow here."""
    return int(df.sparkSession.conf.get("spark.sql.shuffle.partitions"))


def listed(df: DataFrame, n: str, out: str, *by: str) -> DataFrame:
    """A row for each of 0 .. n - 1 in place of each row, in chunks, so that no task lists all of a large one."""
    parts = df.where(F.col(n) > 0).withColumn("__part", F.explode(F.sequence(F.lit(0).cast("long"), F.floor((F.col(n) - 1) / CHUNK)))).repartition(tasks(df), *by, "__part")
    return parts.withColumn(out, F.explode(F.sequence(F.col("__part") * CHUNK, F.least((F.col("__part") + 1) * CHUNK, F.col(n)) - 1))).drop("__part")


def shard_table(sources: DataFrame, rule: Mixture = Mixture()) -> DataFrame:
    """source, shard, n: the blocks that each shard takes of each source; rows of n 0 are left out."""
    total = sources.agg(F.sum("draws")).first()[0] or 0
    numbered = before(sources.select("source", "draws"), [F.col("source").asc_nulls_last()], first="draws")
    each = listed(numbered, "draws", "draw", "source").select("source", (F.col("first") + F.col("draw")).alias("draw"))
    each = each.withColumns({"total": F.lit(total).cast("long"), "keys": keys_of(F.lit(rule.seed).cast("long"))})
    dealt = permuted(each, "draw", "total", "keys", "place").withColumn("shard", F.floor(F.col("place") / rule.shard_blocks).cast("long"))
    return dealt.groupBy("source", "shard").agg(F.count(F.lit(1)).alias("n"))


def draw(sources: DataFrame, rule: Mixture = Mixture()) -> DataFrame:
    """One row a draw, made from the table of shards: source, shard, draw (its number among the source's), block."""
    shards = settle(shard_table(sources, rule).withColumn("range", F.floor(F.col("shard") / CHUNK)))
    ahead = Window.partitionBy("source").orderBy("range").rowsBetween(Window.unboundedPreceding, -1)
    bases = shards.groupBy("source", "range").agg(F.sum("n").alias("m")).select(F.col("source").alias("s"), F.col("range").alias("r"), F.coalesce(F.sum("m").over(ahead), F.lit(0)).alias("base"))
    inside = Window.partitionBy("source", "range").orderBy("shard").rowsBetween(Window.unboundedPreceding, -1)
    local = shards.withColumn("inside", F.coalesce(F.sum("n").over(inside), F.lit(0)))
    numbered = local.join(bases, F.col("source").eqNullSafe(F.col("s")) & (F.col("range") == F.col("r")))
    about = sources.select(F.col("source").alias("q"), "n_blocks", keys_of(seed_of(rule, F.col("source"))).alias("keys"))
    numbered = numbered.join(about, F.col("source").eqNullSafe(F.col("q")))
    first = F.col("base") + F.col("inside")
    each = numbered.repartition(tasks(sources), "source", "shard").select("source", "shard", "n_blocks", "keys", F.explode(F.sequence(first, first + F.col("n") - 1)).alias("draw")).withColumn("slot", F.col("draw") % F.col("n_blocks"))
    return permuted(each, "slot", "n_blocks", "keys", "block").select("source", "shard", "draw", "block")


def blocks(placed: DataFrame, rule: Mixture = Mixture()) -> DataFrame:
    """One row for each block that a document has words of, and one for a document without words: block null."""
    first, last = F.floor(F.col("start") / rule.block_words), F.floor((F.col("start") + F.col("size") - 1) / rule.block_words)
    each = placed.withColumn("block", F.explode_outer(F.when(F.col("size") > 0, F.sequence(first, last))))
    lo, hi = F.greatest("start", F.col("block") * rule.block_words), F.least(F.col("start") + F.col("size"), (F.col("block") + 1) * rule.block_words)
    return each.withColumn("from_word", lo - F.col("start")).withColumn("words", F.coalesce(hi - lo, F.lit(0)))


def pieces(placed: DataFrame, sources: DataFrame, rule: Mixture = Mixture(), how: str = "inner") -> DataFrame:
    """The draws joined with the blocks by index: the rows of `blocks` with shard and draw, once for each draw."""
    drawn = draw(sources, rule)
    cut = blocks(placed, rule).withColumnsRenamed({"source": "s", "block": "b"})
    # Its rows are made from a small table, which the planner would take for their number: no broadcast.
    joined = cut.join(drawn.hint("merge"), F.col("s").eqNullSafe(F.col("source")) & (F.col("b") == F.col("block")), how)
    return joined.drop("source", "block").withColumnsRenamed({"s": "source", "b": "block"})


def mix(docs: DataFrame, rule: Mixture = Mixture(), **columns: str) -> DataFrame:
    """doc_id, source, size, source_size, target, taken, the words of the document in the mixture, repeats counted, and
    n_shards, the number of shards that they are in."""
    placed, sources, _ = place(docs, rule, **columns)
    found = pieces(placed, sources, rule, "left").groupBy("row", "doc_id", "source", "size", "source_size", "target")
    return found.agg(F.sum(F.when(F.col("shard").isNotNull(), F.col("words")).otherwise(0)).alias("taken"), F.size(F.collect_set("shard")).cast("long").alias("n_shards")).drop("row")


def words_of(text: Column) -> Column:
    """Words with the white space before them."""
    return F.regexp_extract_all(text, F.lit(r"[\x20\x09-\x0D]*" + WORD_PATTERN), F.lit(0))


def shards(docs: DataFrame, rule: Mixture = Mixture(), id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mixture shard by shard: shard, source, draw, block, doc_id, from_word, words and text, the words themselves."""
    placed, sources, by_row = place(docs.withColumn("__t", F.col(text_col).cast("string")), rule, id_col, text_col, source_col, "__t")
    drawn = pieces(placed.select("row", "source", "size", "start"), sources, rule).where("words > 0")
    # Each document's text is cut once, however often its parts are drawn.
    per = drawn.groupBy("row").agg(F.collect_list(F.struct("shard", "draw", "block", "from_word", "words")).alias("parts"))
    cut = F.flatten(F.transform(F.array(words_of(F.col("__t"))), lambda w: F.transform("parts", lambda p: F.struct(p["shard"].alias("shard"), p["draw"].alias("draw"), p["block"].alias("block"), p["from_word"].alias("from_word"), p["words"].alias("words"), F.array_join(F.slice(w, p["from_word"].cast("int") + 1, p["words"].cast("int")), "").alias("text")))))
    return by_row.join(per, "row").select("doc_id", "source", F.explode(cut).alias("p")).select("p.shard", "source", "p.draw", "p.block", "doc_id", "p.from_word", "p.words", "p.text")


def mixture(docs: DataFrame, rule: Mixture = Mixture(), id_col: str = "doc_id", text_col: str = "text", source_col: str = "source") -> DataFrame:
    """The mixture as documents with the columns of docs: one row for each time that words of a document are drawn.

    The first row of a document has all words drawn at least once, the second those drawn twice or more, and so on.
    Documents without a drawn word don't appear."""
    others = [c for c in docs.columns if c not in (id_col, source_col)]
    held = {c: f"__{i}" for i, c in enumerate(others)}
    placed, sources, by_row = place(docs.withColumnsRenamed(held), rule, id_col, held[text_col], source_col, *held.values())
    times = pieces(placed.select("row", "source", "size", "start"), sources, rule).where("words > 0").groupBy("row", "from_word", "words").agg(F.count(F.lit(1)).cast("int").alias("times"))
    drawn = times.groupBy("row").agg(F.sort_array(F.collect_list(F.struct(F.col("from_word").cast("int").alias("at"), F.col("words").cast("int").alias("n"), "times"))).alias("drawn"))
    rows = by_row.drop("key").join(drawn, "row").withColumn("pass", F.explode(F.sequence(F.lit(1), F.array_max(F.col("drawn.times")))))
    text = F.col(held[text_col])
    parts = F.filter("drawn", lambda d: d["times"] >= F.col("pass"))
    taken = F.aggregate(parts, F.lit(0), lambda a, d: a + d["n"])
    # The words are bound to a name once; written out inside, they would be found again for each part.
    some = F.get(F.transform(F.array(words_of(text)), lambda w: F.array_join(F.transform(parts, lambda d: F.array_join(F.slice(w, d["at"] + 1, d["n"]), "")), "")), F.lit(0))
    rows = rows.withColumn(held[text_col], F.when(taken == F.col("size"), text).otherwise(some))
    names = {v: k for k, v in held.items()}
    out = rows.select(F.col("doc_id").alias(id_col), F.col("source").alias(source_col), *[F.col(c).alias(names[c]) for c in held.values()])
    return out.select(*docs.columns)


def permuted_sql(relation: str, index: str, n: str, seed: str, out: str) -> str:
    """`permuted` in DuckDB's SQL: a relation with one more column."""
    k = f"(length(bin({n})) - 1)"
    made = f"(select *, {index} x, cast(1 as bigint) << {k} pw, {k} // 2 lo, {k} - {k} // 2 hi from {relation})"
    for one, two in ([f"(({seed} * {a} + {b}) % {PRIME} % {1 << 30})" for a, b in turn] for turn in KEYS):
        low = "(x & ((cast(1 as bigint) << lo) - 1))"
        step = f"(({low} << hi) | xor(x >> lo, (({low} + {one}) * ({low} + {two}) % {PRIME}) & ((cast(1 as bigint) << hi) - 1)))"
        made = f"(select * replace ((case when x < pw then {step} else x end + {n} // 3 + {one} % ({n} // 3 + 1)) % {n} as x) from {made})"
    return f"(select * exclude (x, pw, lo, hi), x {out} from {made})"


def sql(rule: Mixture = Mixture()) -> str:
    w = "case (row_number() over (order by source nulls last) - 1) % 3 when 0 then 5 when 1 then 2 else 1 end"
    each = "(select source, first_draw, nb, seed, draws_of_all, unnest(range(draws)) i from s where draws > 0)"
    blocks_ = permuted_sql(f"(select *, i % nb slot, first_draw + i place0, cast({rule.seed} as bigint) whole from {each})", "slot", "nb", "seed", "block")
    dealt = permuted_sql(f"(select source, place0, draws_of_all, whole from {blocks_})", "place0", "draws_of_all", "whole", "place")
    return f"""
with d as materialized (select row_number() over () rid, doc_id, source, cast(coalesce(len(regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+')), 0) as bigint) size, md5(coalesce(cast(doc_id as varchar), '')) k from documents),
p as (select *, coalesce(cast(sum(size) over (partition by source order by k, doc_id nulls first, size, rid rows between unbounded preceding and 1 preceding) as bigint), 0) b from d),
s0 as (select source, cast(sum(size) as bigint) source_size from d group by source),
s1 as (select *, cast({w} as bigint) weight from s0),
s2 as (select *, cast(sum(source_size) over () as bigint) total, coalesce(cast(sum(source_size) over (order by source_size / weight, source nulls last rows between unbounded preceding and 1 preceding) as bigint), 0) below,
  cast(sum(weight) over (order by source_size / weight, source nulls last rows between current row and unbounded following) as bigint) from_here from s1),
s3 as (select *, weight * (total - {rule.most} * below) > source_size * {rule.most} * from_here f from s2),
s4 as (select *, total - {rule.most} * coalesce(cast(sum(case when f then source_size end) over () as bigint), 0) rs, cast(sum(case when not f then weight end) over () as bigint) rw from s3),
s5 as (select source, source_size, case when f then cast(source_size * {rule.most} as double) else cast(weight * rs as double) / rw end target from s4),
s6 as (select *, cast(ceil(source_size / {rule.block_words}) as bigint) nb, case when source_size > 0 then cast(floor(target / source_size) as bigint) else 0 end rounds from s5),
s7 as (select *, rounds * nb + least(cast(round((target - rounds * source_size) / {rule.block_words}) as bigint), nb) draws from s6),
s as materialized (select *, cast(('0x' || substr(md5('{rule.seed}:' || coalesce('s' || source, 'n')), 1, 7)) as bigint) seed, cast(sum(draws) over () as bigint) draws_of_all, coalesce(cast(sum(draws) over (order by source nulls last rows between unbounded preceding and 1 preceding) as bigint), 0) first_draw from s7),
g as (select source, block, i from {blocks_}),
h as (select source, place // {rule.shard_blocks} shard, row_number() over (partition by source order by place // {rule.shard_blocks}) - 1 i from {dealt}),
t as materialized (select g.source, g.block, h.shard from g join h on g.source is not distinct from h.source and g.i = h.i),
c as (select *, unnest(range(b // {rule.block_words}, (b + size - 1) // {rule.block_words} + 1)) block from p where size > 0),
j as (select c.rid, sum(least(c.b + size, (c.block + 1) * {rule.block_words}) - greatest(c.b, c.block * {rule.block_words})) taken, count(distinct shard) n_shards from c join t on c.source is not distinct from t.source and c.block = t.block group by c.rid)
select d.doc_id, d.size, s.source_size, s.target, cast(coalesce(j.taken, 0) as bigint) taken, coalesce(j.n_shards, 0) n_shards from d left join j using (rid) join s on d.source is not distinct from s.source"""
