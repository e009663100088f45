"""Near-duplicate documents: MinHash signatures joined within a Hamming distance by a multi-index.

A signature has chunks * symbols MinHash values. Signatures that differ in at most chunks * (errors + 1) - 1 places have,
by the pigeonhole principle, a chunk with at most `errors` differences. The allowed errors are enumerated: for each
chunk and each choice of `errors` places, the other places make a key, so every such pair has a key in common.

Texts with the same set of shingles are one class, and only classes are joined. Each key links its classes to the least
of them; links count only if the full sets confirm them, so a group of n copies makes about n links, not n * n. Where a
key's classes are still in different components after that, the pairs across components are found by how they differ
from one of their family (see `across`) and confirmed too. So the components are those of all confirmed pairs with a
common key.

Words are lower-cased (A-Z) and split at white space; a text with fewer words than a shingle is one shingle, one without
words has none and is linked with nothing. Shingles are compared by 64-bit hashes, classes named by one. Null text is
empty. Rows with a null id are linked with nothing: component null, kept. Rows that share an id are classified one by one.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pandas as pd
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import settle
from .components import components

U = np.uint64
#: Entries of a worker's memory of word hashes, after which it starts anew.
KNOWN_WORDS = 150_000
#: Pairs of one class that are confirmed in one task.
PARTNERS = 256
#: Bits of the bitmap of ids that is broadcast, and of one of its rows, as Spark makes them.
BITMAP, PIECE = 1 << 26, 1 << 15


@dataclass(frozen=True)
class NearDup:
    """Two sets are linked if 100 * common >= percent * union."""

    words: int = 3
    percent: int = 85
    chunks: int = 8
    symbols: int = 5
    errors: int = 1
    seed: int = 20_240_101

    @property
    def places(self) -> int:
        return self.chunks * self.symbols

    @property
    def guaranteed(self) -> int:
        return self.chunks * (self.errors + 1) - 1


def mixed(x: np.ndarray) -> np.ndarray:
    """A one-to-one scramble of 64-bit numbers (the finaliser of MurmurHash3)."""
    x = x ^ (x >> U(33))
    x = x * U(0xFF51AFD7ED558CCD)
    x = x ^ (x >> U(33))
    x = x * U(0xC4CEB9FE1A85EC53)
    return x ^ (x >> U(33))


class Shingler:
    def __init__(self, rule: NearDup):
        self.rule, self.known = rule, {}
        draw = np.random.default_rng(rule.seed)
        odd = lambda n: draw.integers(0, 2**63, n, dtype=U) * U(2) + U(1)
        self.by_word, self.times, self.plus = odd(rule.words), odd(rule.places), odd(rule.places)
        self.by_symbol = odd(rule.symbols)
        self.drops = list(combinations(range(rule.symbols), rule.errors))

    def shingles(self, text: str | None) -> np.ndarray:
        """Sorted distinct hashes of a text's shingles."""
        words = (text or "").encode().lower().split()
        if not words:
            return np.empty(0, dtype=U)
        known = self.known
        if len(known) > KNOWN_WORDS:
            known.clear()
        for w in set(words).difference(known):
            known[w] = xxhash.xxh64_intdigest(w)
        h = np.fromiter(map(known.__getitem__, words), dtype=U, count=len(words))
        k = self.rule.words
        if len(h) < k:
            return mixed((h * self.by_word[: len(h)]).sum(dtype=U, keepdims=True) + np.array([len(h)], dtype=U) * U(0x9E3779B97F4A7C15))
        total = h[: len(h) - k + 1] * self.by_word[0]
        for i in range(1, k):
            total = total + h[i : len(h) - k + 1 + i] * self.by_word[i]
        return np.unique(mixed(total))

    def signature(self, shingles: np.ndarray) -> np.ndarray:
        least = np.full(self.rule.places, ~U(0))
        for lo in range(0, len(shingles), 4096):
            least = np.minimum(least, (shingles[lo : lo + 4096, None] * self.times + self.plus).min(axis=0))
        return least

    def keys(self, signatures: np.ndarray) -> np.ndarray:
        """Keys of each row of signatures: a chunk's values without each choice of `errors` places."""
        r = self.rule
        by_chunk = mixed(signatures).reshape(len(signatures), r.chunks, r.symbols) * self.by_symbol
        whole = by_chunk.sum(axis=2, dtype=U)
        out = []
        for n, drop in enumerate(self.drops):
            tag = (np.arange(r.chunks, dtype=U) * U(len(self.drops)) + U(n + 1)) * U(0x9E3779B97F4A7C15)
            out.append(mixed(whole - by_chunk[:, :, list(drop)].sum(axis=2, dtype=U) + tag))
        return np.concatenate(out, axis=1)


def class_of(shingles: np.ndarray) -> int:
    return int(np.int64(np.uint64(xxhash.xxh3_64_intdigest(shingles.tobytes()))))


def signed(docs: DataFrame, rule: NearDup) -> DataFrame:
    """doc_id, n_shingles, class and keys of each document."""

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingler = Shingler(rule)
        for batch in batches:
            for lo in range(0, len(batch), 1024):
                some = batch.iloc[lo : lo + 1024]
                sets = [shingler.shingles(t) for t in some["text"]]
                signatures = np.array([shingler.signature(s) for s in sets], dtype=U).reshape(len(sets), rule.places)
                keys = shingler.keys(signatures).view(np.int64)
                yield pd.DataFrame({"doc_id": some["doc_id"], "n_shingles": [len(s) for s in sets], "class": [class_of(s) for s in sets], "keys": list(keys)})

    # Ids travel as text: pandas would turn whole numbers beside nulls into floats.
    named = docs.select(F.col("doc_id").cast("string").alias("doc_id"), "text")
    return named.mapInPandas(part, "doc_id string, n_shingles long, class long, keys array<long>").withColumn("doc_id", F.col("doc_id").cast("long"))


def may_be_in(rows: DataFrame, ids: DataFrame, by: str = "doc_id") -> DataFrame:
    """rows whose id, the column `by`, is in ids, and a few others: about one in BITMAP / (number of ids).

    A bitmap of hashed ids is broadcast, of 8 MB at most however many ids there are, so texts and sets that nobody asks for
    aren't dealt out for a join by id."""
    at = F.pmod(F.xxhash64(by), F.lit(BITMAP))
    bits = ids.select(at.alias("at")).groupBy(F.floor(F.col("at") / PIECE).alias("__piece")).agg(F.bitmap_construct_agg(F.col("at") % PIECE).alias("__bits"))
    byte = F.expr(f"cast(conv(hex(substr(__bits, cast(__at % {PIECE} div 8 as int) + 1, 1)), 16, 10) as int)")
    hit = (F.floor(F.col("__at") / PIECE) == F.col("__piece")) & (F.getbit(byte, F.col("__at") % 8) == 1)
    return rows.withColumn("__at", at).join(F.broadcast(bits), hit, "left_semi").drop("__at")


def full_sets(classes: DataFrame, docs: DataFrame, rule: NearDup) -> DataFrame:
    """class and set, from the text of one document of each class: texts are read again, but those alone."""

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        shingler = Shingler(rule)
        for batch in batches:
            for lo in range(0, len(batch), 256):
                sets = [shingler.shingles(t) for t in batch["text"].iloc[lo : lo + 256]]
                yield pd.DataFrame({"class": [class_of(s) for s in sets], "set": [s.view(np.int64) for s in sets]})

    ids = settle(classes.select(F.col("first_doc").alias("doc_id")).distinct())
    texts = may_be_in(docs, ids).join(ids, "doc_id", "left_semi")
    return texts.select("doc_id", "text").mapInPandas(part, "class long, set array<long>").dropDuplicates(["class"])


def with_sets(pairs: DataFrame, sets: DataFrame) -> DataFrame:
    """pairs (a, b, ...) with the sets of both, as and bs.

    One class of a large group is a in many pairs, its partners are b in few. Such a class meets its partners in several
    tasks, PARTNERS in each, with a copy of its set; what is dealt to them is known before sets are joined. Sets that no pair
    asks for on a side, as those of all but the centers where a is a center, aren't dealt out for it."""
    pairs = settle(pairs)
    of = lambda x: may_be_in(sets, pairs.select(F.col(x).alias("class")), "class")
    busy = pairs.groupBy("a").agg(F.ceil(F.count(F.lit(1)) / PARTNERS).cast("int").alias("parts")).where("parts > 1")
    dealt = pairs.join(busy, "a", "left").withColumn("part", F.coalesce(F.pmod(F.xxhash64("b"), F.col("parts")), F.lit(0)).cast("int")).drop("parts")
    copies = of("a").join(busy, F.col("class") == F.col("a"), "left").select(F.col("class").alias("a"), F.col("set").alias("as"), F.explode(F.sequence(F.lit(0), F.coalesce("parts", F.lit(1)) - 1)).alias("part"))
    return dealt.join(of("b").withColumnsRenamed({"class": "b", "set": "bs"}), "b").join(copies, ["a", "part"]).drop("part")


def confirmed(pairs: DataFrame, sets: DataFrame, rule: NearDup) -> DataFrame:
    """The pairs (a, b) of classes whose full sets are similar enough."""
    left = with_sets(pairs, sets)
    common = F.size(F.array_intersect("as", "bs"))
    return left.withColumn("common", common).where(100 * F.col("common") >= rule.percent * (F.size("as") + F.size("bs") - F.col("common"))).select("a", "b")


def fits(x: str, y: str, rule: NearDup):
    """Sizes that a linked pair may have."""
    return 100 * F.least(x, y) >= rule.percent * F.greatest(x, y)


def across(members: DataFrame, sets: DataFrame, rule: NearDup) -> DataFrame:
    """Pairs of members of a center in different components that may be similar enough: a superset of those that are.

    members: a (the center), b (a member), label (the member's component), linked (is b similar to a; if a's size allows
    that, it has been tested). Let D be the shingles that b and its center don't share. Two members differ in
    D(x) + D(y) - 2 * common of them, which may be at most limit = (100 - percent) / (100 + percent) * (their sizes);
    members in different components must thus have (D(x) + D(y) - limit) / 2 differences in common, at least one, as
    members without any would both be linked with the center. A linked member must share almost half of its differences,
    since its partner, not being linked, has more than the limit of them. Hence a prefix join of the differences, rarest
    first: where two members first meet, each must have enough of them left. Copies of one text differ from it each in
    their own way, so few of them meet. A component that most of a difference's members are in is joined from one side
    only, so its members don't meet each other."""
    p, q = rule.percent, 100 + rule.percent
    d = with_sets(members, sets).select("a", "b", "label", "linked", F.size("bs").alias("n"), F.concat(F.array_except("bs", "as"), F.array_except("as", "bs")).alias("diff")).withColumn("d", F.size("diff"))
    each = settle(d.select("a", "b", "label", "linked", "n", "d", F.explode("diff").alias("shingle")))
    spread = each.groupBy("a", "shingle").agg(F.count(F.lit(1)).alias("df"), (F.min("label") < F.max("label")).alias("mixed")).where("df > 1")
    # Differences that only one member has come first and meet nothing: their number is all that is needed.
    ordered = each.join(spread, ["a", "shingle"]).groupBy("a", "b", "label", "linked", "n", "d").agg(F.sort_array(F.collect_list(F.struct("df", "shingle", "mixed"))).alias("met"))
    own = F.col("d") - F.size("met")
    widest = F.col("n") * (100 - p) / F.lit(p)
    common = F.when(F.col("linked"), F.floor(F.col("d") * p / q) + 1).otherwise(F.ceil((F.col("d") + F.greatest(F.lit(0), F.col("d") - widest) - widest) / 2))
    length = F.least(F.col("d"), F.col("d") - F.greatest(F.lit(1), common) + 1).cast("int") - own
    prefix = ordered.where(length > 0).select("a", "b", "label", "n", "d", own.alias("own"), F.posexplode(F.slice("met", F.lit(1), length)).alias("i", "x"))
    prefix = settle(prefix.where("x.mixed").select("a", "b", "label", "n", "d", (F.col("own") + F.col("i")).alias("at"), F.col("x.shingle").alias("shingle")))
    by_label = prefix.groupBy("a", "shingle", "label").agg(F.count(F.lit(1)).alias("classes"))
    mixed = by_label.groupBy("a", "shingle").agg(F.max_by("label", F.struct("classes", "label")).alias("most"), F.count(F.lit(1)).alias("labels")).where("labels > 1").select("a", "shingle", "most")
    side = lambda df, x: df.select("a", "shingle", *[F.col(c).alias(f"{x}_{c}") for c in ("b", "label", "n", "d", "at")])
    open_ = prefix.join(mixed, ["a", "shingle"])
    left, right = side(open_.where(F.col("label") != F.col("most")), "x"), side(open_, "y")
    limit = F.floor((F.col("x_n") + F.col("y_n")) * (100 - p) / F.lit(q))
    enough = F.least(F.col("x_d") - F.col("x_at"), F.col("y_d") - F.col("y_at")) * 2 >= F.col("x_d") + F.col("y_d") - limit
    may = (F.col("x_label") != F.col("y_label")) & fits("x_n", "y_n", rule) & enough
    return left.join(right, ["a", "shingle"]).where(may).select(F.least("x_b", "y_b").alias("a"), F.greatest("x_b", "y_b").alias("b")).distinct()


def labelled(classes: DataFrame, labels: DataFrame, name: str = "label") -> DataFrame:
    """classes with their component's label; a class without links is one of its own."""
    found = labels.select(F.col("node").alias("__node"), F.col("label").alias("__label"))
    return classes.join(found, F.col("class") == F.col("__node"), "left").withColumn(name, F.coalesce("__label", "class")).drop("__node", "__label")


def in_open_families(members: DataFrame) -> DataFrame:
    """Members (class, family, label, ...) of the families that have more than one component."""
    several = members.groupBy("family").agg(F.min("label").alias("lo"), F.max("label").alias("hi")).where("lo < hi").select("family")
    return members.join(several, "family")


def clustered(docs: DataFrame, rule: NearDup = NearDup(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, n_shingles, component_id and kept of each document."""
    return classified(docs, rule, id_col, text_col).drop("class")


def classified(docs: DataFrame, rule: NearDup = NearDup(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The columns of `clustered`, and class."""
    docs = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    found = settle(signed(docs, rule))
    linked = found.where("n_shingles > 0 and doc_id is not null")
    classes = settle(linked.groupBy("class").agg(F.min("doc_id").alias("first_doc"), F.max("n_shingles").alias("n"), F.max("keys").alias("keys")))
    each = classes.select(F.explode("keys").alias("key"), "class")
    firsts = each.groupBy("key").agg(F.min("class").alias("a"), F.count(F.lit(1)).alias("size")).where("size > 1")
    shared = settle(each.join(firsts, "key").select("class", "a", "size"))
    n_of = classes.select("class", "n")
    pairs = settle(shared.where("a <> class").select("a", F.col("class").alias("b")).distinct())
    fitting = lambda df: df.join(n_of.withColumnsRenamed({"class": "a", "n": "na"}), "a").join(n_of.withColumnsRenamed({"class": "b", "n": "nb"}), "b").where(fits("na", "nb", rule)).select("a", "b")
    keyed = shared.groupBy("class").agg(F.sum("size").alias("common"))
    sets = settle(full_sets(classes.join(keyed, "class", "left_semi"), docs, rule))

    # Classes that keys connect are a family, and its center the class whose keys are the commonest: the text that the
    # others are copies of, if there is one. All are held against the center first, which links most of those that link.
    members = settle(labelled(keyed, components(pairs), "family"))
    centers = members.groupBy("family").agg(F.max_by("class", F.struct("common", "class")).alias("a"))
    held = settle(members.join(centers, "family").where("class <> a").select("family", "a", F.col("class").alias("b")))
    links = settle(confirmed(fitting(held.select("a", "b")), sets, rule))
    labels = components(links)
    # Then against the least class of each key, unless a path of links is there already.
    ends = [labelled(n_of.select("class"), labels).withColumnsRenamed({"class": x, "label": f"{x}_label"}) for x in ("a", "b")]
    apart = pairs.join(ends[0], "a").join(ends[1], "b").where("a_label <> b_label").select("a", "b")
    links = settle(links.unionByName(confirmed(fitting(apart), sets, rule)).distinct())
    labels = components(links)

    # Where a family has more than one component still, the pairs across them are looked for.
    still = in_open_families(labelled(members.select("class", "family"), labels)).select(F.col("class").alias("b"), "label")
    linked_to = links.select("a", "b").unionByName(links.select(F.col("b").alias("a"), F.col("a").alias("b"))).withColumn("linked", F.lit(True))
    rest = held.select("a", "b").join(still, "b").join(linked_to, ["a", "b"], "left").fillna(False, ["linked"])
    more = settle(across(rest, sets, rule))
    if not more.isEmpty():
        labels = components(links.unionByName(confirmed(more, sets, rule)))

    of_class = labelled(classes.select("class", "first_doc"), labels)
    least = of_class.groupBy("label").agg(F.min("first_doc").alias("component_id"))
    named = of_class.join(least, "label").select("class", "component_id")
    out = found.select("doc_id", "n_shingles", "class").join(named, "class", "left")
    component = F.when(F.col("doc_id").isNull(), None).when(F.col("n_shingles") == 0, F.col("doc_id")).otherwise(F.col("component_id"))
    out = out.select("doc_id", "n_shingles", "class", component.alias("component_id"))
    return out.withColumn("kept", F.coalesce(F.col("doc_id") == F.col("component_id"), F.lit(True)))


def keep_one(docs: DataFrame, rule: NearDup = NearDup(), id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs without the members of a component but the one with the smallest id; repeated rows become one."""
    gone = settle(classified(docs, rule, id_col, text_col).where("not kept").select(F.col("doc_id").alias("__id"), F.col("class").alias("__class")).distinct())
    again = docs.groupBy(F.col(id_col).cast("long").alias("__id")).count().where("count > 1 and __id is not null").select("__id", F.lit(True).alias("__again"))
    marks = gone.select("__id", F.lit(False).alias("__again")).unionByName(again).groupBy("__id").agg(F.max("__again").alias("__again"))
    marked = docs.join(marks, F.col(id_col) == F.col("__id"), "left")
    # Only ids that occur again, which are few, have rows to compare and to tell apart by class.
    once = marked.where("__again is null")
    shingler = Shingler(rule)

    def classes_of(texts: pd.Series) -> pd.Series:
        return pd.Series([class_of(shingler.shingles(t)) for t in texts], dtype="int64")

    repeated = marked.where("__again").withColumn("__class", F.pandas_udf(classes_of, "long")(F.col(text_col).cast("string")))
    repeated = repeated.join(gone, ["__id", "__class"], "left_anti").withColumn("__text", F.xxhash64(text_col)).dropDuplicates([id_col, "__text"])
    return once.select(*docs.columns).unionByName(repeated.select(*docs.columns))


def sql(words: int = 3, percent: int = 85) -> str:
    """Every pair of documents with a shingle in common, in DuckDB's SQL."""
    return f"""
with recursive d as materialized (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\\x20\\x09-\\x0D]+') w from documents),
s as materialized (select distinct doc_id, unnest(case when len(w) = 0 then [] when len(w) < {words} then [array_to_string(w, ' ')]
  else list_transform(range(1, len(w) - {words} + 2), lambda i: array_to_string(w[i:i + {words} - 1], ' ')) end) g from d),
n as materialized (select doc_id, count(*) n from s group by doc_id),
p as (select x.doc_id a, y.doc_id b, count(*) c from s x join s y on x.g = y.g and x.doc_id < y.doc_id group by 1, 2),
l as materialized (select a, b from p join n na on a = na.doc_id join n nb on b = nb.doc_id where 100 * c >= {percent} * (na.n + nb.n - c)),
e as materialized (select a, b from l union select b, a from l),
r as (select a, b from e union select r.a, e.b from r join e on r.b = e.a),
m as (select a doc_id, min(b) m from r group by a)
select d.doc_id, coalesce(n.n, 0) n_shingles, least(d.doc_id, coalesce(m.m, d.doc_id)) component_id, d.doc_id = least(d.doc_id, coalesce(m.m, d.doc_id)) kept
from d left join n using (doc_id) left join m using (doc_id)"""
