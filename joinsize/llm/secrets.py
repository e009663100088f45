"""Secret scanning with corpus-wide ownership.

Candidates of every kind are found in whole texts by built-in regular expressions. The hash of a candidate's secret part
is aggregated over the corpus by distinct repositories and owners: a value that many owners have, or that one owner has
in many repositories, is a widely copied example; one that stays with its owner, in few repositories, looks live.
Candidates of the wide kind, `other`, are reported only if they look live; those of the base kinds always are.

In `documents` a repository is a document (doc_id) and its owner the source; a table with columns of its own for these
names them by repo_col and owner_col.

Positions are code points, end exclusive. Null text is empty and has no spans; a null owner is an owner of its own;
repeated rows are scanned once each. No Python runs on the executors.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import settle

# The kinds in the order of reports. Each has a pattern, the group that holds the secret (0: all of the
# match) and the fewest characters of that group. Runs of access and hex are matched from their start, so a least number of
# repeats finds the same spans as dropping short runs; assignments are matched first and dropped then, as a short value may
# hold a keyword of its own.
KINDS = (
    ("assign", r"""(?:[Pp][Aa][Ss][Ss][Ww][Oo][Rr][Dd]|[Pp][Aa][Ss][Ss][Ww][Dd]|[Ss][Ee][Cc][Rr][Ee][Tt]|[Tt][Oo][Kk][Ee][Nn]|[Aa][Pp][Ii]_?[Kk][Ee][Yy])["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", 1, 6),
    ("access", r"AKIA[A-Z0-9]{16,}", 0, 20),
    ("hex", r"[0-9a-f]{24,}", 0, 24),
    ("other", r"(?:gh[opsu]_|sk_live_|xox[abp]-|AIza|eyJ)[A-Za-z0-9_.=-]{16,}|[A-Za-z0-9+/_-]{40,}", 0, 20),
)
BASE = 3


@dataclass(frozen=True)
class Ownership:
    """A value of at most live_owners owners and live_repositories repositories looks live; one of example_owners owners
    or example_repositories repositories, or more, is a copied example."""

    live_owners: int = 1
    live_repositories: int = 3
    example_owners: int = 3
    example_repositories: int = 10
    salts: int = 32


def hits(text: Column, kind: int) -> Column:
    """All matches of a kind in order: what stands before each since the last one, its length and its secret's hash."""
    _, pattern, group, least = KINDS[kind]
    found = F.regexp_extract_all(text, F.lit(pattern), F.lit(0))
    value = F.regexp_extract_all(text, F.lit(pattern), F.lit(group)) if group else found
    made = F.transform(
        F.arrays_zip(found.alias("m"), F.split(text, pattern, -1).alias("g"), value.alias("v")),
        lambda x, i: F.struct(F.lit(kind).alias("kind"), i.alias("pos"), F.length(x["g"]).alias("gap"), F.length(x["m"]).alias("size"), (F.length(x["v"]) >= least).alias("valid"), F.sha2(x["v"], 256).alias("digest")),
    )
    # The text after the last match makes one entry more than there are matches.
    return F.when(F.regexp_like(text, F.lit(pattern)), F.filter(made, lambda x: x["size"].isNotNull()))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", repo_col: str = "doc_id", owner_col: str = "source", rule: Ownership = Ownership()) -> tuple[DataFrame, DataFrame]:
    """The documents (row, doc_id) and their spans: row, kind, start, end, digest, repositories, owners, live, copied."""
    text = F.coalesce(F.col("text"), F.lit(""))
    source = docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text"), F.coalesce(F.col(repo_col).cast("string"), F.lit("")).alias("repo"), F.coalesce(F.col(owner_col).cast("string"), F.lit("")).alias("owner"))
    parts = [F.coalesce(hits(text, k), F.expr("array()").cast("array<struct<kind:int,pos:int,gap:int,size:int,valid:boolean,digest:string>>")) for k in range(len(KINDS))]
    narrow = settle(source.select(F.monotonically_increasing_id().alias("row"), "doc_id", "repo", "owner", F.concat(*parts).alias("hits")))
    each = narrow.where(F.size("hits") > 0).select("row", "repo", "owner", F.explode("hits").alias("h")).select("row", "repo", "owner", "h.*")
    end = F.sum(F.col("gap").cast("long") + F.col("size")).over(Window.partitionBy("row", "kind").orderBy("pos").rowsBetween(Window.unboundedPreceding, 0))
    spans = each.withColumn("end", end).withColumn("start", F.col("end") - F.col("size")).where("valid").drop("gap", "size", "pos", "valid")
    owners = spans.groupBy("digest", "repo", "owner").agg(F.lit(1).alias("one")).groupBy("digest").agg(F.count_distinct("repo").alias("repositories"), F.count_distinct("owner").alias("owners"))
    # A value that a third of the corpus copies would meet in one task: rows go to one of `salts` copies of its counts.
    salted = spans.withColumn("salt", F.pmod(F.xxhash64("row", "start"), F.lit(rule.salts)).cast("int"))
    counts = owners.withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(rule.salts - 1))))
    known = salted.join(counts, ["digest", "salt"]).drop("salt")
    by_start = Window.partitionBy("row").orderBy("start", "kind")
    base = F.col("kind") < BASE
    before = F.max(F.when(base, F.col("end"))).over(by_start.rowsBetween(Window.unboundedPreceding, -1))
    after = F.min(F.when(base, F.col("start"))).over(by_start.rowsBetween(1, Window.unboundedFollowing))
    known = known.withColumn("free", (F.coalesce(before, F.lit(0)) <= F.col("start")) & (F.coalesce(after, F.col("end")) >= F.col("end")))
    known = known.withColumns({"live": (F.col("owners") <= rule.live_owners) & (F.col("repositories") <= rule.live_repositories), "copied": (F.col("owners") >= rule.example_owners) | (F.col("repositories") >= rule.example_repositories)})
    return narrow.select("row", "doc_id"), known.where(base | (F.col("free") & F.col("live"))).drop("free")


def report(docs: DataFrame, spans: DataFrame) -> DataFrame:
    """One row a document: counts of the base kinds, the digest of its base spans, all spans as text, how many of them look
    live or copied, and the largest numbers of repositories and owners that one of their values has."""
    names = F.array(*[F.lit(k[0]) for k in KINDS])
    listed = spans.groupBy("row").agg(
        *[F.count_if(F.col("kind") == i).alias(f"n_{k[0]}") for i, k in enumerate(KINDS)],
        F.count_if("live").alias("n_live"),
        F.count_if("copied").alias("n_copied"),
        F.max("repositories").alias("most_repositories"),
        F.max("owners").alias("most_owners"),
        F.sort_array(F.collect_list(F.struct("start", "kind", "end"))).alias("found"),
    )
    text = lambda xs: F.array_join(F.transform(xs, lambda x: F.concat_ws(":", F.get(names, x["kind"]), x["start"].cast("string"), x["end"].cast("string"))), ",")
    base = F.filter("found", lambda x: x["kind"] < BASE)
    joined = docs.join(listed, "row", "left").withColumn("found", F.coalesce("found", F.expr("array()").cast("array<struct<start:bigint,kind:int,end:bigint>>")))
    count = lambda name: F.coalesce(F.col(name), F.lit(0)).cast("long").alias(name)
    return joined.select("doc_id", count("n_assign"), count("n_access"), count("n_hex"), F.sha2(text(base), 256).alias("base_sha256"), text(F.col("found")).alias("spans"), count("n_other"), count("n_live"), count("n_copied"), count("most_repositories"), count("most_owners"))


def sql(rule: Ownership = Ownership()) -> str:
    """The same for documents, in DuckDB's SQL."""
    quoted = [k[1].replace("'", "''") for k in KINDS]
    parts = "\n union all ".join(
        f"select rid, repo, owner, {i} kind, {least} least, regexp_extract_all(t, '{p}') m, string_split_regex(t, '{p}') g, regexp_extract_all(t, '{p}', {group}) v from d where regexp_matches(t, '{p}')" for i, (p, (_, _, group, least)) in enumerate(zip(quoted, KINDS))
    )
    name = "case kind " + " ".join(f"when {i} then '{k[0]}'" for i, k in enumerate(KINDS)) + " end"
    return f"""
with d as materialized (select row_number() over () rid, doc_id, coalesce(cast(doc_id as varchar), '') repo, coalesce(source, '') owner, coalesce(text, '') t from documents),
raw as ({parts}),
h as (select rid, repo, owner, kind, least, unnest(m) m, unnest(g[1:len(m)]) g, unnest(v) v, unnest(range(len(m))) pos from raw),
s as (select rid, repo, owner, kind, least, v, cast(sum(length(g) + length(m)) over (partition by rid, kind order by pos) as bigint) e, length(m) n from h),
c as (select rid, repo, owner, kind, e - n b, e, sha256(v) digest from s where length(v) >= least),
o as (select *, owners <= {rule.live_owners} and repositories <= {rule.live_repositories} live, owners >= {rule.example_owners} or repositories >= {rule.example_repositories} copied
  from (select digest, count(distinct repo) repositories, count(distinct owner) owners from c group by digest)),
k as (select c.*, o.repositories, o.owners, o.live, o.copied, coalesce(max(case when kind < {BASE} then e end) over (partition by rid order by b, kind rows between unbounded preceding and 1 preceding), 0) <= b
  and coalesce(min(case when kind < {BASE} then b end) over (partition by rid order by b, kind rows between 1 following and unbounded following), e) >= e free from c join o using (digest)),
f as (select rid, kind, b, repositories, owners, live, copied, {name} || ':' || b || ':' || e x from k where kind < {BASE} or (free and live)),
a as (select rid, count(*) filter (kind = 0) n_assign, count(*) filter (kind = 1) n_access, count(*) filter (kind = 2) n_hex, count(*) filter (kind = 3) n_other,
  count(*) filter (live) n_live, count(*) filter (copied) n_copied, max(repositories) most_repositories, max(owners) most_owners,
  string_agg(x, ',' order by b, kind) filter (kind < {BASE}) base, string_agg(x, ',' order by b, kind) spans from f group by rid)
select doc_id, coalesce(n_assign, 0) n_assign, coalesce(n_access, 0) n_access, coalesce(n_hex, 0) n_hex, sha256(coalesce(base, '')) base_sha256, coalesce(spans, '') spans,
  coalesce(n_other, 0) n_other, coalesce(n_live, 0) n_live, coalesce(n_copied, 0) n_copied, coalesce(most_repositories, 0) most_repositories, coalesce(most_owners, 0) most_owners from d left join a using (rid)"""
