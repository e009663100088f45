"""Language identification by cross-parsing entropy.

Labelled text of each language is held as a suffix automaton. A text is parsed against it into phrases, each the longest
match with the labelled text from where the last phrase ended; a symbol that doesn't occur there is a phrase of its own.
Phrases times the bits that point at one, log2 of the labelled text's length, over the text's length estimate the
entropy of the text crossed with the language, and the language with the least wins.

Texts are lower-cased, and everything between letters is one space. Every letter that was learnt takes part: the commonest
have a symbol each, the others a pair of symbols, as in a code of variable length. Letters that no language has learnt
share a symbol that occurs nowhere.

Texts are cut into segments that numpy parses side by side, one table lookup a symbol for all of them. A segment is first
parsed as if a phrase began with it; those whose predecessor ends inside a phrase are then parsed again from the state it
ends in, until no segment's first state changes. So phrases are those of the whole text, in one piece.

Null texts, and those without a letter, are `und` with score 0. The score is the second-best language's phrases over
those of both, 1 if there is one language only. Without labelled text all are `und`. Ties go to the first language by name.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import bounded_ids, held_out

SEGMENT = 512
#: Letters with a symbol of their own.
SINGLE = 200
UNDECIDED = "und"


@dataclass(frozen=True)
class LabelledBounds:
    """What may be gathered for the automata: documents of a language, characters of one, symbols of all of them.

    `table_bytes` bounds the tables of all languages together, which go to every worker: where there are so many
    languages or letters that they would be larger, each language learns from fewer symbols, all from the same number."""

    documents: int = 60
    longest_text: int = 20_000
    symbols: int = 40_000
    table_bytes: int = 256 << 20


def automaton(symbols: list[int]) -> list[dict[int, int]]:
    """Transitions of the suffix automaton of a sequence; state 0 is the start."""
    steps, links, longest, last = [{}], [-1], [0], 0
    for x in symbols:
        new = len(steps)
        steps.append({})
        links.append(0)
        longest.append(longest[last] + 1)
        p = last
        while p != -1 and x not in steps[p]:
            steps[p][x] = new
            p = links[p]
        if p != -1:
            q = steps[p][x]
            if longest[p] + 1 == longest[q]:
                links[new] = q
            else:
                twin = len(steps)
                steps.append(dict(steps[q]))
                links.append(links[q])
                longest.append(longest[p] + 1)
                while p != -1 and steps[p].get(x) == q:
                    steps[p][x] = twin
                    p = links[p]
                links[q] = links[new] = twin
        last = new
    return steps


class Symbols:
    """Letters as small numbers. 0 is what stands between words, 1 any letter not learnt; common letters have a number of
    their own, rarer ones a first and a second number."""

    def __init__(self, letters: list[str]):
        """letters: those learnt, commonest first."""
        own, rare = letters[:SINGLE], letters[SINGLE:]
        second = max(1, int(np.ceil(np.sqrt(len(rare)))))
        first = -(-len(rare) // second)
        self.size = 2 + len(own) + first + (second if rare else 0)
        self.of, self.then = np.zeros(0x110000, dtype=np.uint16), np.zeros(0x110000, dtype=np.uint16)
        for i in range(0x110000):
            if chr(i).isalpha():
                self.of[i] = 1
        for n, c in enumerate(own, 2):
            self.of[ord(c)] = n
        for n, c in enumerate(rare):
            self.of[ord(c)] = 2 + len(own) + n // second
            self.then[ord(c)] = 2 + len(own) + first + n % second
        self.pairs = bool(rare)

    def __call__(self, text: str) -> np.ndarray:
        """A text's symbols, runs of 0 made one, none at the ends."""
        points = np.frombuffer(text.lower().encode("utf-32-le", "surrogatepass"), dtype=np.uint32)
        x = self.of[points]
        if not len(x):
            return x
        kept = (x != 0) | (np.concatenate(([1], x[:-1])) != 0)
        x, points = x[kept], points[kept]
        if self.pairs:
            both = np.stack([x, self.then[points]], axis=1).ravel()
            # A first number always stays; a second one only where there is one.
            both = both[(np.arange(len(both)) % 2 == 0) | (both != 0)]
            x = both
        if len(x) and x[0] == 0:
            x = x[1:]
        return x[:-1] if len(x) and x[-1] == 0 else x


class CrossParser:
    """A table for each language: rows are states, columns the symbols that occur in it, one for those that don't, and
    the padding after a text's end."""

    PHRASE = 1 << 30

    def __init__(self, texts: dict[str, str], bounds: LabelledBounds = LabelledBounds()):
        self.names = sorted(n for n, t in texts.items() if any(c.isalpha() for c in t))
        counts = Counter(c for n in self.names for c in texts[n].lower() if c.isalpha())
        self.symbols = Symbols([c for c, _ in sorted(counts.items(), key=lambda x: (-x[1], x[0]))])
        learnt = [self.symbols(texts[n])[: bounds.symbols] for n in self.names]
        # An automaton has fewer than twice as many states as symbols; a state is a row of 32-bit numbers.
        widths = [len(np.unique(x)) + 2 for x in learnt]
        most = max(64, bounds.table_bytes // (8 * max(1, sum(widths))))
        self.tables, self.columns, self.bits = [], [], []
        for x in learnt:
            x = x[:most]
            known = np.unique(x)
            width = len(known) + 2
            # Columns: a symbol that doesn't occur (0), those that do, padding (the last one).
            column = np.zeros(self.symbols.size + 1, dtype=np.int64)
            column[known] = np.arange(1, len(known) + 1)
            column[-1] = width - 1
            steps = automaton(column[x].tolist())
            table = np.full((len(steps), width), -1, dtype=np.int32)
            for state, to in enumerate(steps):
                for c, y in to.items():
                    table[state, c] = y
            # Where no match goes on a phrase begins: with this symbol if it occurs, or as this symbol alone.
            begins = np.where(table[0] >= 0, table[0], 0) + self.PHRASE
            table = np.where(table >= 0, table, begins[None, :])
            table[0] = begins
            table[:, -1] = np.arange(len(steps))
            self.tables.append(table.astype(np.int32).ravel())
            self.columns.append(column)
            self.bits.append(np.log2(max(2, len(x))))

    def parsed(self, language: int, segments: np.ndarray, states: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Phrases that begin in each segment (a column of symbols), from a state each, and the states they end in."""
        table, columns = self.tables[language], self.columns[language]
        width, begun = int(columns[-1]) + 1, np.zeros(len(states), dtype=np.int32)
        for x in segments:
            to = table[states * width + columns[x]]
            begun += to >> 30
            states = (to & (self.PHRASE - 1)).astype(np.int64)
        return begun, states

    def phrases(self, parts: list[np.ndarray]) -> np.ndarray:
        """Phrases of each text by language."""
        counts = np.asarray([-(-len(p) // SEGMENT) for p in parts])
        matrix = np.full((int(counts.sum()), SEGMENT), self.symbols.size, dtype=np.uint16)
        flat, at = matrix.ravel(), 0
        for p, n in zip(parts, counts):
            flat[at * SEGMENT : at * SEGMENT + len(p)] = p
            at += n
        columns = np.ascontiguousarray(matrix.T)
        owner = np.repeat(np.arange(len(parts)), counts)
        follows = np.concatenate(([False], owner[1:] == owner[:-1])) if len(owner) else np.zeros(0, dtype=bool)
        out = []
        for language in range(len(self.names)):
            first = np.zeros(len(matrix), dtype=np.int64)
            begun, last = self.parsed(language, columns, first)
            while True:
                should = np.where(follows, np.concatenate(([0], last[:-1])), 0)
                again = np.flatnonzero(should != first)
                if not len(again):
                    break
                first = should
                begun[again], last[again] = self.parsed(language, np.ascontiguousarray(columns[:, again]), first[again])
            out.append(np.bincount(owner, weights=begun, minlength=len(parts)))
        return np.stack(out, axis=1)

    def predict(self, texts: list[str | None]) -> list[tuple[str, float]]:
        out: list[tuple[str, float]] = [(UNDECIDED, 0.0)] * len(texts)
        parts = [self.symbols(t) if t and self.names else np.zeros(0, dtype=np.uint16) for t in texts]
        some, size = [], 0
        for i, p in enumerate(parts):
            if len(p):
                some.append(i)
                size += len(p)
            if some and (size > 2_000_000 or i == len(parts) - 1):
                entropy = self.phrases([parts[j] for j in some]) * np.asarray(self.bits)
                for j, e in zip(some, entropy):
                    best = int(e.argmin())
                    rest = np.delete(e, best)
                    out[j] = (self.names[best], float(rest.min() / (rest.min() + e[best])) if len(rest) else 1.0)
                some, size = [], 0
        return out


def train(docs: DataFrame, bounds: LabelledBounds = LabelledBounds(), id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> CrossParser:
    """Automata of labelled documents that aren't held out; ids are chosen first, and only their texts are gathered."""
    labelled = docs.select(F.col(id_col).alias("id"), F.col(lang_col).cast("string").alias("lang"), F.col(text_col).alias("text")).where(F.col("id").isNotNull() & F.col("lang").isNotNull() & ~held_out(F.col("id")) & (F.length("text") <= bounds.longest_text))
    chosen = bounded_ids(labelled, "id", bounds.documents, "lang").withColumnRenamed("lang", "chosen")
    got = labelled.join(F.broadcast(chosen), "id").where(F.col("lang") == F.col("chosen")).select("lang", "text", F.xxhash64("id").alias("order")).toPandas()
    texts = {name: "\n".join(part.sort_values(["order", "text"])["text"]) for name, part in got.groupby("lang")}
    return CrossParser(texts, bounds)


def identify(docs: DataFrame, parser: CrossParser, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """doc_id, lang_pred and score of each document."""
    kind = docs.schema[id_col].dataType.simpleString()
    held = docs.sparkSession.sparkContext.broadcast(parser)

    def part(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        for batch in batches:
            for lo in range(0, len(batch), 512):
                some = batch.iloc[lo : lo + 512]
                found = held.value.predict(some["text"].tolist())
                yield pd.DataFrame({"doc_id": some["doc_id"], "lang_pred": [x[0] for x in found], "score": [x[1] for x in found]})

    # Ids travel as text: pandas would turn whole numbers beside nulls into floats.
    source = docs.select(F.col(id_col).cast("string").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    return source.mapInPandas(part, "doc_id string, lang_pred string, score double").withColumn("doc_id", F.col("doc_id").cast(kind))
