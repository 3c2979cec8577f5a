"""What is kept between the steps of a query, and let go together."""

from __future__ import annotations

import atexit
import tempfile
import threading
import uuid
from collections.abc import Iterator
from contextlib import contextmanager

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession

_KEPT: list[DataFrame] = []
_SCRATCH: list[Scratch] = []  # noqa: F821
_OWN = threading.local()


def keep(df: DataFrame) -> DataFrame:
    """Persists an index or a round; a lost executor's part is computed again, and the
    hashed draws come out the same."""
    _KEPT.append(df.persist(StorageLevel.MEMORY_AND_DISK))
    if (mine := getattr(_OWN, "kept", None)) is not None:
        mine.append(df)
    return df


@contextmanager
def let_go() -> Iterator[None]:
    """What this thread keeps inside goes at the end, whatever others keep meanwhile."""
    before, _OWN.kept = getattr(_OWN, "kept", None), []
    try:
        yield
    finally:
        for df in _OWN.kept:
            df.unpersist()
        _OWN.kept = before


#: Rows of a part of a kept relation, at least.
PART_ROWS = 500_000


def keep_few(df: DataFrame, rows: int) -> DataFrame:
    """Persists about so many narrow rows in no more parts than they or the cores need: what
    is read again and again should not come in parts of a few rows."""
    return keep(df.coalesce(max(df.sparkSession.sparkContext.defaultParallelism, rows // PART_ROWS + 1)))


class Scratch:
    """Tables in the folder all executors share, to cut long lineages of rounds."""

    def __init__(self, spark: SparkSession):
        base = spark.conf.get("spark.checkpoint.dir", None)
        if not base:
            if not spark.sparkContext.master.startswith("local["):
                raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
            base = "file://" + tempfile.mkdtemp(prefix="evendraw-")
        self.spark, self.root = spark, f"{base}/evendraw-{uuid.uuid4().hex}"
        _SCRATCH.append(self)

    def put(self, df: DataFrame) -> DataFrame:
        path = f"{self.root}/{uuid.uuid4().hex}"
        df.write.parquet(path)
        return self.spark.read.schema(df.schema).parquet(path)

    def clear(self) -> None:
        sc = self.spark.sparkContext
        if sc._jsc is not None:
            path = sc._jvm.org.apache.hadoop.fs.Path(self.root)
            path.getFileSystem(sc._jsc.hadoopConfiguration()).delete(path, True)


def kept() -> int:
    """How much is kept, to let go of what comes after."""
    return len(_KEPT)


def release_all(tables: bool = False, since: int = 0) -> None:
    """Lets go of everything kept, or of what came since; tables too at the end of a
    session."""
    for df in _KEPT[since:]:
        df.unpersist()
    del _KEPT[since:]
    if tables:
        for s in _SCRATCH:
            try:
                s.clear()
            except Exception:  # the session may have ended before the interpreter
                continue
        _SCRATCH.clear()


atexit.register(release_all, True)
