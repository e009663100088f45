"""The kernel of sketch trials in the executors' JVMs: BitSums.java, compiled by the compiler that Spark itself compiles its
queries with, and sent to the executors as a jar. Where that can't be done, trials fall back on `blocks.BitSums` in Python."""

from __future__ import annotations

import os
import tempfile
import zipfile
import zlib
from pathlib import Path

import numpy as np
from pyspark.sql import Column, SparkSession
from pyspark.sql import functions as F

from . import blocks

NAME, CLASS = "joinsize_bit_sums", "joinsize.BitSums"
#: Rows that the end of a segment costs as much time as.
SEGMENT = 80


def available(spark: SparkSession) -> bool:
    """Whether the session has the kernel; it is made on the first call, and tried once."""
    try:
        if not spark.catalog.functionExists(NAME):
            make(spark)
            one = planned(["0:k0:"], [np.arange(40)], np.ones((40, 1), np.int64))
            got = spark.range(1, numPartitions=1).select(sums(F.lit(bytearray(one)), F.col("id"), F.col("id") + 9)).first()[0]
            expected = blocks.BitSums({"k0": np.arange(40)}, np.ones((40, 1), np.int64)).of(blocks.coefficients(0, ["k0"], range(9)))
            if not np.array_equal(unpacked(got, 1), expected):
                raise ValueError("the kernel's sums are not those of blocks.BitSums")
    except Exception as error:
        import warnings

        warnings.warn(f"sketch trials run in Python, as the JVM's kernel can't be had: {str(error)[:300]}", stacklevel=2)
        return False
    return True


def make(spark: SparkSession) -> None:
    jvm = spark._jvm
    loader = lambda: jvm.java.lang.Thread.currentThread().getContextClassLoader()
    compiler = jvm.org.codehaus.janino.SimpleCompiler()
    compiler.setParentClassLoader(loader())
    compiler.cook(Path(__file__).with_name("BitSums.java").read_text())
    classes = compiler.getBytecodes()
    handle, path = tempfile.mkstemp(prefix="joinsize-", suffix=".jar")
    with os.fdopen(handle, "wb") as out, zipfile.ZipFile(out, "w") as jar:
        for name in classes:
            jar.writestr(name.replace(".", "/") + ".class", bytes(classes[name]))
    spark.sql(f"ADD JAR '{path}'")
    kernel = loader().loadClass(CLASS).newInstance()
    spark._jsparkSession.udf().register(NAME, kernel, spark._jsparkSession.parseDataType('"binary"'))


def sums(data: Column, first: Column, last: Column) -> Column:
    """For a block and the redraws from first on and before last: binary, for `unpacked`."""
    return F.call_function(NAME, data, first, last)


def unpacked(data: bytes, columns: int) -> np.ndarray:
    """By column, bit and redraw."""
    return np.frombuffer(data, np.int64).reshape(columns, blocks.BITS, -1)


def segments(values: list[np.ndarray], x: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Rows, ends of segments of them and what a segment's rows count for in each column: x is the sum of that. Rows of the
    same counts are together; where few rows have the same, columns are apart, or the bits of their counts."""
    every = [np.asarray(v) for v in reversed(values)]

    def kinds(columns):
        rows = np.flatnonzero(x[:, columns].any(axis=1))
        rows = rows[np.lexsort([*[v[rows] for v in every], *[x[rows, c] for c in columns]])]
        own = x[np.ix_(rows, columns)]
        ends = np.append(np.flatnonzero((own[1:] != own[:-1]).any(axis=1)) + 1, len(rows)) if len(rows) else np.zeros(0, np.int64)
        times = np.zeros((len(ends), x.shape[1]), np.int64)
        times[:, columns] = own[ends - 1]
        return [(rows, ends, times)]

    def bits(c):
        out = []
        for b in range(int(x[:, c].max(initial=0)).bit_length()):
            rows = np.flatnonzero((x[:, c] >> b) & 1)
            if len(rows):
                times = np.zeros((1, x.shape[1]), np.int64)
                times[0, c] = 1 << b
                out.append((rows[np.lexsort([v[rows] for v in every])], np.array([len(rows)]), times))
        return out

    cost = lambda plan: sum(len(rows) + SEGMENT * len(ends) for rows, ends, _ in plan)
    apart = [part for c in range(x.shape[1]) for part in min(kinds([c]), bits(c), key=cost)]
    plan = min(kinds(list(range(x.shape[1]))), apart, key=cost)
    starts = np.cumsum([0, *[len(rows) for rows, _, _ in plan]])
    return np.concatenate([rows for rows, _, _ in plan]), np.concatenate([ends + s for (_, ends, _), s in zip(plan, starts)]), np.concatenate([times for _, _, times in plan])


def planned(heads: list[str], values: list[np.ndarray], x: np.ndarray) -> bytes:
    """A block for the kernel. heads: what the texts begin with whose digests are a family's coefficients."""
    rows, ends, times = segments(values, x)
    whole = lambda v: np.asarray(v, np.int64).tobytes()
    names = [h.encode() for h in heads]
    steps = [np.diff(np.asarray(v, np.int64)[rows], prepend=0) for v in values]
    parts = [whole([len(heads), x.shape[1], len(rows), len(ends)]), *[whole([len(h)]) + h for h in names], *map(whole, steps), whole(ends), whole(times)]
    return zlib.compress(b"".join(parts), 1)
