"""Packing by power-of-two decomposition.

Every document's ids (with a closing id) are cut into pieces whose lengths are the longest sequence length, as often as
it fits, and then the powers of two in what is left. A piece is a sequence of its own, so no sequence crosses documents
and none is padded; sequences of equal length share a bucket, from which batches of one shape are read.
Rows stay where they are: packing is one narrow pass without a shuffle.

Null text counts as empty; a null id is carried through; repeated rows are packed once each.
"""

from __future__ import annotations

import os
import re
import zlib
from collections.abc import Iterator
from functools import lru_cache
from itertools import chain

import numpy as np
import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

CLOSING_ID = 1
LONGEST = 2048
#: Entries that a worker's memory of encoded words and chunks may hold before it starts anew.
KNOWN_WORDS = 600_000


#: The vocabulary's own word rule, for texts of Latin letters (below U+0250) without the digits and signs of UNUSUAL.
CHUNK = re.compile(r"'s|'t|'re|'ve|'m|'ll|'d|[^\W\d_]+|\d|(?:[^\s\w]|_)+")
UNUSUAL = re.compile(r"[\x1c-\x1f\xb2\xb3\xb9\xbc-\xbe\u0130\u0250-\U0010ffff]|<\|")


UNUSUAL_LATIN_1 = bytes(i for i in range(256) if UNUSUAL.match(chr(i)))


def plain(text: str) -> bool:
    """True where the word rule holds; texts of Latin-1 are told without looking at each character."""
    try:
        body = text.encode("latin-1")
    except UnicodeEncodeError:
        return not UNUSUAL.search(text)
    return "<|" not in text and len(body.translate(None, UNUSUAL_LATIN_1)) == len(body)


class ChunkEncoder:
    """Ids of whole texts as little-endian 32-bit bytes, by a file of the tokenizers library.

    The vocabulary joins nothing across the chunks of its word rule, so each chunk is encoded once and remembered. That
    holds for texts of plain Latin letters; others go to the library whole."""

    def __init__(self, path: str, cached: bool = True):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.cached, self.known = cached, {}
        vocabulary = self.tokenizer.get_vocab()
        self.ends_word = np.zeros(max(vocabulary.values()) + 1, dtype=bool)
        self.ends_word[[i for token, i in vocabulary.items() if token.endswith("</w>")]] = True

    def whole(self, texts: list[str]) -> list[bytes]:
        return [np.asarray(e.ids, dtype="<u4").tobytes() for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False)]

    def learn(self, words: set[str]) -> None:
        """Words between white space from the chunks in them, and chunks from the library."""
        known = self.known
        if len(known) > KNOWN_WORDS:
            known.clear()
        words = words.difference(known)
        fresh = {w for w in words if w.isalpha()}
        made = list(words - fresh)
        split = list(map(CHUNK.findall, made))
        fresh = list(fresh.union(set(chain.from_iterable(split)).difference(known)))
        # Many chunks go as one text: a chunk's last id is one of those that end a word, and no other is.
        for at in range(0, len(fresh), 1024):
            some = fresh[at : at + 1024]
            ids = np.asarray(self.tokenizer.encode_batch_fast([" ".join(some)], add_special_tokens=False)[0].ids, dtype="<u4")
            ends = (4 * (np.flatnonzero(self.ends_word[ids]) + 1)).tolist()
            if len(ends) != len(some):
                raise ValueError("the vocabulary does not mark the ends of words")
            body = ids.tobytes()
            known.update(zip(some, map(body.__getitem__, map(slice, [0, *ends], ends))))
        get = known.__getitem__
        known.update(zip(made, [b"".join(map(get, s)) for s in split]))

    def __call__(self, texts: list[str]) -> list[bytes]:
        split = [t.lower().split() if self.cached and plain(t) else None for t in texts]
        self.learn(set(chain.from_iterable(s for s in split if s)))
        get = self.known.__getitem__
        rest = iter(self.whole([t for t, s in zip(texts, split) if s is None]))
        return [next(rest) if s is None else b"".join(map(get, s)) for s in split]


@lru_cache(maxsize=2)
def encoder(path: str, cached: bool = True) -> ChunkEncoder:
    """One for each Python worker, kept from task to task."""
    return ChunkEncoder(path, cached)


def piece_lengths(n: int, longest: int = LONGEST) -> list[int]:
    """n as whole sequences, then powers of two, longest first."""
    return [longest] * (n // longest) + [1 << b for b in range(longest.bit_length() - 1, -1, -1) if (n % longest) >> b & 1]


PIECES = T.StructType(
    [
        T.StructField("doc_id", T.StringType()),
        T.StructField("start", T.LongType()),
        T.StructField("length", T.LongType()),
        T.StructField("ids_crc32", T.LongType()),
        T.StructField("doc_tokens", T.LongType()),
        T.StructField("ids", T.BinaryType()),
    ]
)


def pack(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", longest: int = LONGEST, with_ids: bool = True, cached: bool = True) -> DataFrame:
    """One row per sequence: doc_id, start, length, ids_crc32, doc_tokens, sequence_id, offset, bucket and, if asked for,
    ids (little-endian unsigned 32-bit). `longest` is a power of two."""
    if longest < 1 or longest & (longest - 1):
        raise ValueError("longest must be a power of two")
    closing = np.asarray([CLOSING_ID], dtype="<u4").tobytes()

    def pieces(batches: Iterator[pd.DataFrame]) -> Iterator[pd.DataFrame]:
        encode = encoder(tokenizer_path, cached)
        for batch in batches:
            for lo in range(0, len(batch), 256):
                ids, texts = batch.iloc[lo : lo + 256, 0].tolist(), batch.iloc[lo : lo + 256, 1].tolist()
                rows: list[tuple] = []
                for doc, body in zip(ids, encode([t or "" for t in texts])):
                    body += closing
                    n, at = len(body) // 4, 0
                    view = memoryview(body)
                    for length in piece_lengths(n, longest):
                        part = view[4 * at : 4 * (at + length)]
                        rows.append((doc, at, length, zlib.crc32(part), n, bytes(part) if with_ids else None))
                        at += length
                yield pd.DataFrame(rows, columns=PIECES.names)

    # Ids travel as text: pandas would turn whole numbers beside nulls into floats.
    source = docs.select(F.col(id_col).cast("string").alias("doc_id"), F.col(text_col).cast("string").alias("text"))
    out = source.mapInPandas(pieces, PIECES).withColumn("doc_id", F.col("doc_id").cast(docs.schema[id_col].dataType))
    # A piece is a sequence, so any number that no other row has will do; this one needs no exchange of rows.
    out = out.withColumn("sequence_id", F.monotonically_increasing_id()).withColumn("offset", F.lit(0).cast("long")).withColumn("bucket", F.col("length"))
    return out if with_ids else out.drop("ids")


def write_buckets(packed: DataFrame, path: str) -> None:
    """Sequences by length, one folder a bucket: batches of one shape need no padding."""
    packed.write.partitionBy("bucket").mode("overwrite").parquet(path)
