"""What the training-data operators share: input normalisation, scratch tables, expression helpers."""

from __future__ import annotations

import atexit
import re
import sys
import tempfile
import uuid

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

_written: list[tuple[SparkSession, str]] = []
#: The scratch folder of a one-machine session; the session's own settings are left alone.
_own: list[str] = []


def shared_folder(spark: SparkSession) -> str:
    """The folder that driver and executors share. Only a session of one machine (master local) may name none."""
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    if not spark.sparkContext.master.startswith("local[") and spark.sparkContext.master != "local":
        raise ValueError("spark.checkpoint.dir has to name a folder that driver and executors share")
    if not _own:
        _own.append(f"file://{tempfile.mkdtemp(prefix='kindred-')}")
    return _own[0]


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write df to the shared folder and read it back: lineage ends here, and sizes are known from the files."""
    spark = df.sparkSession
    path = f"{shared_folder(spark)}/kindred-{name}-{uuid.uuid4().hex}"
    df.write.option("compression", "zstd").parquet(path)
    _written.append((spark, path))
    return spark.read.schema(df.schema).parquet(path)


@atexit.register
def _tidy() -> None:
    for spark, path in _written:
        try:
            jvm = spark.sparkContext._jvm
            at = jvm.org.apache.hadoop.fs.Path(path)
            at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(at, True)
        except Exception:  # the session may have ended; the folder is scratch space
            return


#: Bounds of an Arrow batch, in rows and bytes: what a Python worker holds of whole texts at a time.
BATCH_ROWS, BATCH_BYTES = 1_000, 4 << 20


def small_batches(spark: SparkSession) -> None:
    """Lower the session's Arrow batches to BATCH_ROWS and BATCH_BYTES where they are larger: both may change at run time.

    Called by the registered queries and the pipeline's stages, never by the operators, which take the session as it is.
    """
    for name, most in (("spark.sql.execution.arrow.maxRecordsPerBatch", BATCH_ROWS), ("spark.sql.execution.arrow.maxBytesPerBatch", BATCH_BYTES)):
        now = int(re.sub(r"[^0-9-]", "", spark.conf.get(name)) or 0)
        if not 0 < now <= most:
            spark.conf.set(name, str(most))


def id_and_text(docs: DataFrame, key: str = "doc_id", text: str = "text") -> DataFrame:
    """Only the two columns an operator reads, so that other columns can't clash; a null text is an empty one."""
    return docs.select(F.col(key).cast("bigint").alias(key), F.coalesce(F.col(text), F.lit("")).alias(text))


def per_process(key: str, make):
    """make(), once in a process: functions travel by value, so what they hold in modules is not kept between tasks."""
    kept = vars(sys.modules["pyspark"]).setdefault("_kindred_kept", {})
    if key not in kept:
        kept[key] = make()
    return kept[key]


def let(value: Column, body) -> Column:
    """Bind value once for use inside lambdas, which would evaluate it again for each element."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def held_out(key: Column) -> Column:
    """Rows never used for learning: crc32 of the id's text leaves 2 on division by 4."""
    return F.coalesce(F.pmod(F.crc32(key.cast("string").cast("binary")), F.lit(4)) == 2, F.lit(False))


def bounded_sample(df: DataFrame, key: str, bound: int) -> DataFrame:
    """About `bound` rows at most, chosen by a hash of the key: the same rows whatever the partitioning."""
    n = df.count()
    if n <= bound:
        return df
    return df.where(F.pmod(F.xxhash64(F.col(key), F.lit("sample")), F.lit(1_000_000)) < int(1_000_000 * bound / n))
