"""Helpers that the operators of this subpackage share."""

from __future__ import annotations

import ctypes
import gc
import os
import re
import sys
import tempfile
import types
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: Vocabulary files of public tokenizers; they stay outside the repository.
TOKENIZERS = os.environ.get("PUBLIC_TOKENIZERS", "/opt/tokenizers")
#: The key that a production run gets from its secret store.
PSEUDONYM_KEY = os.environ.get("PSEUDONYM_KEY", "pseudonyms of the test tables")
#: Bytes of a batch that a Python worker gets.
ARROW_BYTES = 8 << 20
#: ASCII white space as Java and Python regular expressions write it.
SPACE = "\\x20\\x09-\\x0D"


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder that the cluster names; one of its own where none is named and all
    runs in one process. Executors of a cluster would not see that one: there it is an error."""
    sc = spark.sparkContext
    if sc.getCheckpointDir() is None:
        named = sc.getConf().get("spark.checkpoint.dir", None)
        if not named and not re.match(r"local(\[|$)", sc.master):
            raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
        sc.setCheckpointDir(named or tempfile.mkdtemp(prefix="checkpoint-"))
    return sc.getCheckpointDir()


def cut(df: DataFrame) -> DataFrame:
    """Writes ``df`` once to the shared checkpoint folder and goes on from there."""
    shared_folder(df.sparkSession)
    return df.checkpoint()


def written(df: DataFrame) -> DataFrame:
    """``df`` as a Parquet table in the shared folder, for tables that hold texts."""
    path = f"{shared_folder(df.sparkSession)}/table-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.parquet(path)


def released(spark: SparkSession) -> None:
    """Lets Spark delete the shuffle files of plans that are done and no longer named."""
    gc.collect()
    spark.sparkContext._jvm.System.gc()


def sent_in_parts(df: DataFrame) -> DataFrame:
    """``df``, of which Python workers then get at most about ``ARROW_BYTES`` at a time: a batch of
    so many rows alone has no bound in bytes where texts are long."""
    conf = df.sparkSession.conf
    name = "spark.sql.execution.arrow.maxBytesPerBatch"
    digits = conf.get(name).lower().removesuffix("b")
    if not digits.isdigit() or int(digits) > ARROW_BYTES:
        conf.set(name, str(ARROW_BYTES))
    return df


def worker_store(owner: str) -> dict:
    """What a Python worker keeps for an operator from one task to the next, such as models.

    A worker serves one operator after another: what the last one kept goes when the next one asks.
    """
    store = sys.modules.setdefault("_worker_store", types.ModuleType("_worker_store")).__dict__
    if store.get("owner") != owner:
        store.clear()
        store["owner"] = owner
        gc.collect()
    # What earlier tasks freed goes back to the machine, which the worker shares with a JVM.
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):  # another C library
        pass
    return store


def octets(text: Column) -> Column:
    """UTF-8 bytes of a text, none for null."""
    return F.coalesce(F.octet_length(text), F.lit(0)).cast("long")


def free_name(df: DataFrame, want: str) -> str:
    """A column name that ``df`` does not have yet, whatever the case of its letters."""
    have = {c.lower() for c in df.columns}
    name = want
    while name.lower() in have:
        name = f"_{name}"
    return name


def escaped(name: str) -> str:
    return "`" + re.sub("`", "``", name) + "`"
