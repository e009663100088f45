"""Line deduplication by site-relative frequency.

Pages are grouped by host. The share of a host's pages that hold a line tells boilerplate from content: lines of more
than `ratio` of the pages, and of at least `least_pages`, are dropped from the pages of that host, whatever their length. Lines are
compared without white space at their ends; blank lines stay.

A page is a text of its host: by default the same text counts once, however often it was fetched. Otherwise a page with
many copies would make all of its own lines boilerplate and be emptied; copies are for near-duplicate removal to find.
With `distinct_pages` off every row is a page.

Null text has no lines and stays null; a null host is a host of its own; repeated rows are treated alike. Built-in
functions only. Texts meet the lines to drop by an id of host and text, so nothing is gathered by host.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import SALTS, settle, unused


@dataclass(frozen=True)
class Boilerplate:
    ratio: float = 0.02
    least_pages: int = 5
    distinct_pages: bool = True


BLANKS = " \t\r\x0b\x0c"


def bare(line: Column) -> Column:
    return F.trim(line, F.lit(BLANKS))


def twin(*cols: Column) -> tuple[Column, Column]:
    """128 bits of hash."""
    return F.xxhash64(*cols), F.xxhash64(F.lit("twin"), *cols)


def drop_lines(docs: DataFrame, text_col: str = "text", host_col: str | Column = "source", rule: Boilerplate = Boilerplate()) -> DataFrame:
    """docs with the boilerplate lines taken out of text_col, and __lines and __dropped, how many there were and went.

    host_col: a column, or an expression such as `host_of("url")`. Columns of docs named __lines or __dropped are replaced."""
    docs = docs.drop("__lines", "__dropped")
    host, text = F.coalesce((F.col(host_col) if isinstance(host_col, str) else host_col).cast("string"), F.lit("\x00")), F.col(text_col).cast("string")
    n1, n2, gone = unused(docs, "__p1", "__p2", "__drop")
    page = [host, text] if rule.distinct_pages else [host, text, F.monotonically_increasing_id()]
    p1, p2 = twin(*page)
    marked = docs.withColumns({n1: p1, n2: p2})
    if not rule.distinct_pages:
        # Pages are told apart by their rows, so rows must keep their numbers.
        marked = settle(marked)
    some = marked.where(text.isNotNull()).select(host.alias("host"), F.col(n1).alias("p1"), F.col(n2).alias("p2"), text.alias("text"))
    pages = some.select("host", "p1", "p2").dropDuplicates(["p1", "p2"])
    lines = some.select("host", "p1", "p2", F.posexplode(F.split("text", "\n", -1)).alias("pos", "line")).withColumn("line", bare(F.col("line"))).where(F.col("line") != "")
    l1, l2 = twin(F.col("line"))
    # Page, line and place; equal pages fall together here, and lines that a page repeats in the next step.
    placed = lines.select("host", "p1", "p2", "pos", l1.alias("l1"), l2.alias("l2"))
    held = placed.groupBy("host", "l1", "l2", "p1", "p2").agg(F.lit(1).alias("one")).groupBy("host", "l1", "l2").agg(F.count(F.lit(1)).alias("holding")).where(F.col("holding") >= rule.least_pages)
    # The lines of a large host meet its total in as many tasks as there are salts.
    totals = pages.groupBy("host").agg(F.count(F.lit(1)).alias("all_pages")).withColumn("salt", F.explode(F.sequence(F.lit(0), F.lit(SALTS - 1))))
    salted = held.withColumn("salt", F.pmod("l1", F.lit(SALTS)).cast("int"))
    common = salted.join(totals, ["host", "salt"]).where(F.col("holding") > rule.ratio * F.col("all_pages")).select("host", "l1", "l2")
    drops = placed.join(common, ["host", "l1", "l2"]).groupBy("p1", "p2").agg(F.collect_set("pos").alias(gone))
    joined = marked.join(drops.withColumnsRenamed({"p1": n1, "p2": n2}), [n1, n2], "left")
    parts = F.split(text, "\n", -1)
    stay = F.array_except(F.sequence(F.lit(0), F.size(parts) - 1), F.col(gone))
    # The lines are bound to a name once; written out inside, the text would be split again for each of them.
    kept = F.get(F.transform(F.array(parts), lambda p: F.array_join(F.transform(stay, lambda i: F.get(p, i)), "\n")), F.lit(0))
    count = F.when(text.isNull(), 0).otherwise(F.size(parts)).cast("long")
    out = joined.withColumns({"__lines": count, "__dropped": F.coalesce(F.size(gone), F.lit(0)).cast("long")})
    out = out.withColumn(text_col, F.when(F.col(gone).isNull(), F.col(text_col)).otherwise(kept))
    return out.select(*docs.columns, "__lines", "__dropped")


def host_of(url_col: str) -> Column:
    """The host of an address, lower-case, without user and port."""
    return F.lower(F.regexp_extract(F.col(url_col).cast("string"), r"^[A-Za-z][A-Za-z0-9+.-]*://(?:[^/?#@]*@)?([^/?#:]+)", 1))


def sql(rule: Boilerplate = Boilerplate()) -> str:
    blanks = "' ' || chr(9) || chr(13) || chr(11) || chr(12)"
    return f"""
with d as materialized (select row_number() over () rid, doc_id, coalesce(source, chr(1)) host, text from documents),
l as materialized (select rid, host, text, pos, line, trim(line, {blanks}) b from (select rid, host, text, unnest(range(len(string_split(text, chr(10))))) pos, unnest(string_split(text, chr(10))) line from d where text is not null)),
n as (select host, count(distinct text) pages from d where text is not null group by host),
c as (select host, b from l join n using (host) where b <> ''
  group by host, b having count(distinct text) >= {rule.least_pages} and count(distinct text) > {rule.ratio} * max(pages)),
k as (select l.rid, count(*) n_lines, count(c.b) n_dropped, coalesce(string_agg(l.line, chr(10) order by l.pos) filter (c.b is null), '') kept from l left join c on l.host = c.host and l.b = c.b group by l.rid)
select doc_id, coalesce(n_lines, 0) n_lines, coalesce(n_dropped, 0) n_dropped, cast(length(kept) as bigint) n_chars, md5(kept) kept_md5 from d left join k using (rid)"""
