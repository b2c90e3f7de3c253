"""Helpers shared by the operators: table access, lineage cuts in the shared folder, fast word splitting."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder in spark.checkpoint.dir; only where that is unset and Spark runs on this machine alone, a temporary one."""
    conf = spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if conf:
        return conf
    if not spark.sparkContext.master.startswith("local"):
        raise RuntimeError("set spark.checkpoint.dir to a folder that the driver and all executors share")
    own = getattr(spark.sparkContext, "_rankjoin_scratch", None)
    if own is None:
        own = tempfile.mkdtemp(prefix="rankjoin-")
        atexit.register(shutil.rmtree, own, True)
        spark.sparkContext._rankjoin_scratch = own
    return f"file://{own}"


def _remove(spark: SparkSession, path: str) -> None:
    jvm = spark.sparkContext._jvm
    if jvm is None:
        return
    target = jvm.org.apache.hadoop.fs.Path(path)
    target.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(target, True)


def discard(df: DataFrame) -> None:
    """Delete the files behind a frame made by ``cut`` once nothing reads it any more."""
    path = getattr(df, "_cut_path", None)
    if path:
        _remove(df.sparkSession, path)


def cut(df: DataFrame, label: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends there and survives lost executors.

    A collection on the driver then lets Spark's cleaner drop the shuffle files that only the written plan needed.
    """
    spark = df.sparkSession
    path = f"{shared_dir(spark).rstrip('/')}/{label}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    spark.sparkContext._jvm.System.gc()
    back = spark.read.schema(df.schema).parquet(path)
    back._cut_path = path
    return back


#: bytes of a word separator for the two word definitions
SPACES = bytes([0x20, *range(0x09, 0x0E)])


def _lower_table(keep) -> bytes:
    out = bytearray(range(256))
    for b in range(256):
        low = b + 32 if 65 <= b <= 90 else b
        out[b] = low if keep(low) else 0x20
    return bytes(out)


#: A-Z to lower case; the six ASCII white-space bytes to a blank; everything else kept
SPACE_WORDS = _lower_table(lambda b: b not in SPACES)
#: A-Z to lower case; all ASCII but letters and digits to a blank
ALNUM_WORDS = _lower_table(lambda b: 48 <= b <= 57 or 97 <= b <= 122 or b >= 128)


def space_words(raw: bytes) -> list[bytes]:
    """Lower-cased words of ``[^\\x20\\x09-\\x0D]+``."""
    return raw.translate(SPACE_WORDS).split()


def alnum_words(raw: bytes) -> list[bytes]:
    """Lower-cased words of ``[^\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+``."""
    return raw.translate(ALNUM_WORDS).split()


def held_out(doc_id, modulus: int, remainder: int):
    """crc32 of the id's text, modulo; a null id counts as never held out."""
    return F.coalesce(F.crc32(doc_id.cast("string").cast("binary")) % modulus == remainder, F.lit(False))
