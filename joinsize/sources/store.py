"""Synopses on disk: samples and sketches in Parquet, and a catalog that says what each can answer.

A coordinated sample serves the join graph it was built for and no other; a Bernoulli sample serves any. The catalog is
a small table: one row a synopsis. Build metrics come from the build query itself, by an observation, not a second scan."""

from __future__ import annotations

import json
import time
import uuid
from dataclasses import asdict, dataclass

from pyspark.sql import DataFrame, Observation, SparkSession
from pyspark.sql import functions as F

from ..functions.hashing import Hash, choose_hash
from ..operators import bernoulli, correlated, heavy
from ..plans.graph import GraphMismatch, JoinGraph, UnsupportedByMethod


class SynopsisSchemaError(ValueError):
    """A table lacks a join or filter attribute, or attributes of one class can't be compared."""


@dataclass(frozen=True)
class Entry:
    spec_id: str
    table: str
    method: str
    graph: str
    p: float
    seed: int
    attributes: str
    rows_in: int
    rows_kept: int
    rows_null: int
    build_ms: int
    passes: int
    hash: str = "poly"


def read_table(spark: SparkSession, source: str, format: str | None = None, **options) -> DataFrame:
    """parquet, csv, json and orc files by their ending or `format`; a select statement; or the name of a table."""
    kind = format or next((k for k in ("parquet", "csv", "json", "orc") if source.rstrip("/").endswith(f".{k}")), None)
    if kind:
        defaults = {"header": "true", "inferSchema": "true"} if kind == "csv" else {}
        return spark.read.format(kind).options(**(defaults | options)).load(source)
    return spark.sql(source) if source.lstrip().lower().startswith(("select", "with")) else spark.table(source)


def validate(graph: JoinGraph, tables: dict[str, DataFrame], attributes: dict[str, tuple[str, ...]] | None = None) -> None:
    kinds: dict[str, str] = {}
    for a, k in graph.classes().items():
        t, c = a.split(".")
        if t in tables:
            fields = dict(tables[t].dtypes)
            if c not in fields:
                raise SynopsisSchemaError(f"{t} has no column {c}")
            kind = "number" if fields[c] in ("tinyint", "smallint", "int", "bigint") else fields[c]
            if kinds.setdefault(k, kind) != kind:
                raise SynopsisSchemaError(f"{a} is {fields[c]}, other attributes of its class are {kinds[k]}")
    for t, names in (attributes or {}).items():
        if missing := set(names) - set(tables[t].columns):
            raise SynopsisSchemaError(f"{t} has no column {', '.join(sorted(missing))}")


class SynopsisStore:
    def __init__(self, spark: SparkSession, path: str):
        self.spark, self.path = spark, path.rstrip("/")

    def _catalog_path(self) -> str:
        return f"{self.path}/catalog"

    def list(self) -> list[Entry]:
        """Newest last. The catalog has a row a synopsis, so it is read on the driver."""
        try:
            rows = self.spark.read.schema("entry string, at double").json(self._catalog_path()).orderBy("at").collect()
        except Exception as e:
            if "PATH_NOT_FOUND" in str(e):
                return []
            raise
        live: dict[str, Entry] = {}
        for r in rows:
            x = json.loads(r["entry"])
            if x.get("dropped"):
                live.pop(x["spec_id"], None)
            else:
                live[x["spec_id"]] = Entry(**x)
        return list(live.values())

    def _append(self, entry: dict) -> None:
        self.spark.createDataFrame([(json.dumps(entry), time.time())], "entry string, at double").coalesce(1).write.mode("append").json(self._catalog_path())

    def register(self, entry: Entry) -> Entry:
        self._append(asdict(entry))
        return entry

    def drop(self, spec_id: str) -> None:
        """Takes a synopsis out of the catalog; its files may be removed after that."""
        self._append({"spec_id": spec_id, "dropped": True})

    def build(self, table: str, df: DataFrame, graph: JoinGraph, p: float, seed: int = 0, attributes: tuple[str, ...] = (), method: str = "corr", rid: str | None = None, files: int | None = None, hash: str = "seeded", frequent: int = 0) -> Entry:
        """One scan: sample, keep join and filter attributes, write. No shuffle unless the number of files is given.

        Keys may be of any type and any range with the seeded hash; poly is for whole numbers of up to 32 bits and refuses
        others. The catalog says which it was. frequent: so many frequent values of a single join key are listed in the same
        pass (method `hybrid` in the catalog)."""
        validate(graph, {table: df}, {table: attributes})
        columns = graph.columns(table)
        joined = [c for cols in columns.values() for c in cols]
        seen = Observation()
        null = F.lit(False)
        for c in joined:
            null = null | F.col(c).isNull()
        watched = df.select(*dict.fromkeys([*joined, *attributes, *([rid] if rid else [])])).observe(seen, F.count(F.lit(1)).alias("rows_in"), F.count_if(null).alias("rows_null"))
        kinds = dict(df.dtypes)
        hashes: dict[str, Hash] = {}
        if method == "corr":
            hashes = {k: choose_hash(kinds[cols[0]], seed, k, hash) for k, cols in columns.items()}
        elif rid:
            hashes = {f"row_{table}": choose_hash(kinds[rid], seed, f"row_{table}", hash)}
        if method == "bern":
            sample = bernoulli.bernoulli_sample(watched, p, F.col(rid) if rid else None, hashes[f"row_{table}"] if rid else None, seed)
        else:
            sample = correlated.correlated_sample(watched, graph, table, p, hashes, with_hash=True)
        kept = Observation()
        if frequent:
            if method != "corr" or len(columns) != 1:
                raise SynopsisSchemaError("frequent values are listed for correlated samples with one join key")
            method, (k, cols) = "hybrid", next(iter(columns.items()))
            others = tuple(c for c in watched.columns if c != cols[0])
            sample = heavy.sample_and_summary(watched, cols[0], correlated.inclusion_condition(columns, p, hashes), frequent, 8 * frequent, others)
        sample = sample.observe(kept, (F.count_if(F.col("part") == "sample") if frequent else F.count(F.lit(1))).alias("rows_kept"))
        spec, began = uuid.uuid4().hex[:12], time.time()
        (sample.repartition(files) if files else sample).write.parquet(self._data(spec))
        entry = Entry(spec, table, method, graph.signature(), p, seed, ",".join(attributes), seen.get["rows_in"], kept.get["rows_kept"], seen.get["rows_null"], round(1000 * (time.time() - began)), 1, hash)
        return self.register(entry)

    def _data(self, spec_id: str) -> str:
        return f"{self.path}/data/{spec_id}"

    def read(self, entry: Entry) -> DataFrame:
        return self.spark.read.parquet(self._data(entry.spec_id))

    def lookup(self, graph: JoinGraph, method: str = "corr") -> dict[str, Entry]:
        """The newest synopses that can answer for a join graph, one a table and all of one seed and hash."""
        found = [e for e in self.list() if e.method == method and e.table in graph.tables]
        if method != "bern":
            fitting = [e for e in found if e.graph == graph.signature()]
            if not fitting and found:
                raise GraphMismatch("coordinated samples were built for other join graphs; Bernoulli samples serve any")
            found = fitting
        by_seed: dict[tuple, dict[str, Entry]] = {}
        for e in found:
            by_seed.setdefault((e.seed, e.hash) if method != "bern" else (), {})[e.table] = e
        whole = [x for x in by_seed.values() if set(x) == set(graph.tables)]
        if not whole:
            raise GraphMismatch(f"not all of {', '.join(graph.tables)} have a {method} synopsis")
        return whole[-1]

    def estimate(self, graph: JoinGraph, filters: dict | None = None, method: str = "corr", with_interval: bool = False) -> DataFrame:
        """From stored synopses alone: the tables aren't read."""
        entries = self.lookup(graph, method)
        samples, p = {t: self.read(e) for t, e in entries.items()}, {t: e.p for t, e in entries.items()}
        if method == "bern":
            return bernoulli.estimate_bernoulli(graph, samples, p, filters)
        if method == "hybrid":
            if filters:
                raise UnsupportedByMethod("lists of counts can't answer filters: ask for corr or bern")
            parts = {t: heavy.split(samples[t], graph.columns(t)["k0"][0]) for t in samples}
            return heavy.estimate_one_pass(graph, {t: x[0] for t, x in parts.items()}, {t: x[1] for t, x in parts.items()}, p)
        f = correlated.estimate_with_interval if with_interval else correlated.estimate_correlated
        return f(graph, samples, p, filters)
