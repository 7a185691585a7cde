"""Helpers shared by the training-data operators."""

from __future__ import annotations

import ctypes
import re
import tempfile
import uuid

import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: White space of the word contracts, as a Java character class body.
SPACE = r"\x20\x09-\x0D"
WORD = rf"[^{SPACE}]+"


def shared_folder(spark: SparkSession) -> str:
    """The folder all executors share: spark.checkpoint.dir, or in local mode one of our own where it is unset."""
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        context = spark.sparkContext
        if not context._jsc.sc().getCheckpointDir().isDefined():
            if not re.match(r"local(\[|$)", context.master):
                raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
            context.setCheckpointDir(tempfile.mkdtemp(prefix="triplegrid-"))
        folder = context._jsc.sc().getCheckpointDir().get()
    return folder.rstrip("/")


def fresh_path(spark: SparkSession, name: str) -> str:
    return f"{shared_folder(spark)}/triplegrid-{name}-{uuid.uuid4().hex}"


def materialise(df: DataFrame, name: str) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: cuts lineage, survives lost executors."""
    path = fresh_path(df.sparkSession, name)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: What tasks of one kind leave in a Python worker for the next one of that kind: a dictionary a kind.
HELD: dict[str, dict] = {}
#: Blocks of so many bytes are mapped each on its own, so that freeing one returns its pages at once.
MAPPED = 2 << 20


def trimmed(run, kind: str | None = None):
    """``run`` over Arrow batches, with free memory given back to the system when it ends: Python workers outlive a stage and keep what it used.

    What earlier tasks of another ``kind`` hold in the worker is dropped first.
    """

    def generate(batches):
        for other in HELD.keys() - {kind}:
            HELD[other].clear()
        map_large()
        try:
            yield from run(batches)
        finally:
            give_back()

    return generate


def map_large() -> None:
    """Fixes the size from which the C library maps blocks; by itself it raises it with the blocks that are freed."""
    try:
        ctypes.CDLL(None).mallopt(-3, MAPPED)
    except (AttributeError, OSError):
        pass


def give_back() -> None:
    """Returns pages that hold nothing, of Arrow's pool and of the C library where it can."""
    pa.default_memory_pool().release_unused()
    try:
        ctypes.CDLL(None).malloc_trim(0)
    except (AttributeError, OSError):
        pass


def documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/documents.parquet")


def crc_of_id(doc_id: str | Column = "doc_id") -> Column:
    """crc32 of the id written as text; a null id counts as the empty text."""
    as_text = F.coalesce((F.col(doc_id) if isinstance(doc_id, str) else doc_id).cast("string"), F.lit(""))
    return F.crc32(as_text.cast("binary"))


def need(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, so that no other column can clash with the operator's own."""
    return df.select(*[F.col(f"`{n}`") for n in names])


def n_partitions(df: DataFrame, least: int = 1) -> int:
    return max(least, int(df.sparkSession.conf.get("spark.sql.shuffle.partitions")))


def ascii_lower(text: str) -> str:
    """A-Z to a-z and nothing else."""
    return text.translate(_LOWER)


_LOWER = {c: c + 32 for c in range(65, 91)}
