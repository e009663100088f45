"""What the operators of this subpackage share: scratch tables, table readers, the held-out rule."""

from __future__ import annotations

import atexit
import re
import shutil
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

#: White space of the word rule: space and the control characters 9 to 13.
WORD_PATTERN = r"[^\x20\x09-\x0D]+"
#: Parts that the rows of a common value are dealt into.
SALTS = 32


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


#: Folders of our own for sessions without a shared one, as in tests on one machine.
_OWN: dict[str, str] = {}
#: Paths of settled tables, in the order they were written.
_MADE: dict[str, None] = {}


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir, or one of our own where it is unset.

    A folder of our own is on this machine alone, so it will do for a local master only, and goes when Python ends."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if folder:
        return folder
    if not re.fullmatch(r"local(\[.*\])?", spark.sparkContext.master):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    app = spark.sparkContext.applicationId
    if app not in _OWN:
        _OWN[app] = tempfile.mkdtemp(prefix="joinsize-")
        atexit.register(shutil.rmtree, _OWN[app], ignore_errors=True)
    return _OWN[app]


def settle(df: DataFrame) -> DataFrame:
    """Write df to the shared folder and read it again: cuts lineage, survives lost executors, computes df once."""
    spark = df.sparkSession
    path = f"{shared_folder(spark).rstrip('/')}/{spark.sparkContext.applicationId}/{uuid.uuid4().hex}"
    df.write.parquet(path)
    _MADE[path] = None
    out = spark.read.schema(df.schema).parquet(path)
    out.settled_at = path
    return out


def settled() -> list[str]:
    """The tables that `settle` has written and nobody has removed, oldest first."""
    return list(_MADE)


def forget(spark: SparkSession, *paths: str) -> None:
    """Remove settled tables that nothing reads any more."""
    jvm = spark.sparkContext._jvm
    for path in paths:
        at = jvm.org.apache.hadoop.fs.Path(path)
        at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        _MADE.pop(path, None)


def held_out(doc_id: Column) -> Column:
    """True for the rows no label may be learnt from. A null id counts as the empty text."""
    return F.crc32(F.coalesce(doc_id.cast("string"), F.lit(""))) % 5 == 0


def bounded_ids(df: DataFrame, id_col: str, most: int, *by: str) -> DataFrame:
    """At most `most` ids for each value of `by`, the same ones on every run: those of smallest hash.

    They are found in SALTS parts of each value first, so that no task gets all rows of a common one."""
    spread, order = F.xxhash64(F.col(id_col)), [F.xxhash64(F.col(id_col)), F.col(id_col)]
    out = df.select(id_col, *by).withColumn("__salt", F.pmod(spread, F.lit(SALTS)))
    for keys in ((*by, "__salt"), by):
        out = out.withColumn("__rank", F.row_number().over(Window.partitionBy(*keys).orderBy(*order))).where(F.col("__rank") <= most).drop("__rank")
    return out.drop("__salt")


def unused(df: DataFrame, *names: str) -> list[str]:
    """The names, with underscores after those that df has already."""
    taken, out = {c.lower() for c in df.columns}, []
    for name in names:
        while name.lower() in taken:
            name += "_"
        taken.add(name.lower())
        out.append(name)
    return out
