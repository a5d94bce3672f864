"""Helpers shared by the operators: shared storage, table access, hashing."""

from __future__ import annotations

import tempfile
import uuid

import numpy as np
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

TABLES = "documents embeddings pages benchmark labels conversations".split()


def table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share. Where none is set a temporary one serves local sessions; on a cluster that is an error."""
    found = spark.conf.get("spark.checkpoint.dir", None)
    if not found:
        jsc = spark.sparkContext._jsc.sc()
        held = jsc.getCheckpointDir()
        if not held.isDefined():
            if not jsc.isLocal():
                raise ValueError("set spark.checkpoint.dir to a folder that driver and executors share")
            spark.sparkContext.setCheckpointDir(tempfile.mkdtemp(prefix="patternspark-"))
            held = jsc.getCheckpointDir()
        found = held.get()
    return found


def scratch(spark: SparkSession, kind: str) -> str:
    return f"{shared_dir(spark).rstrip('/')}/{kind}-{uuid.uuid4().hex}"


def written(df: DataFrame, kind: str, sort: list[str] | None = None) -> DataFrame:
    """Write ``df`` to the shared folder and read it back: lineage ends here, and no executor holds the only copy."""
    path = scratch(df.sparkSession, kind)
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def drop_written(df: DataFrame) -> None:
    """Delete the files behind a frame that ``written`` returned; nothing may read it afterwards."""
    spark = df.sparkSession
    jvm = spark.sparkContext._jvm
    for f in {x.rsplit("/", 1)[0] for x in df.inputFiles()}:
        path = jvm.org.apache.hadoop.fs.Path(f)
        path.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)


def partitions(spark: SparkSession) -> int:
    return int(spark.conf.get("spark.sql.shuffle.partitions", "200"))


# Polynomial hashes of all byte ranges of a buffer, modulo 2**64.
_BASE = np.uint64(0x9E3779B97F4A7C15 | 1)
_POWERS: dict[str, np.ndarray] = {}


def _powers(n: int) -> tuple[np.ndarray, np.ndarray]:
    if len(_POWERS.get("up", ())) < n:
        size = max(n, 1 << 20)
        up = np.full(size, _BASE, np.uint64)
        up[0] = 1
        down = np.full(size, np.uint64(pow(int(_BASE), -1, 2**64)), np.uint64)
        down[0] = 1
        _POWERS.update(up=np.cumprod(up), down=np.cumprod(down))
    return _POWERS["up"][:n], _POWERS["down"][:n]


def mix64(x: np.ndarray) -> np.ndarray:
    """A bijective finaliser on unsigned 64-bit integers."""
    x = x ^ (x >> np.uint64(30))
    x = x * np.uint64(0xBF58476D1CE4E5B9)
    x = x ^ (x >> np.uint64(27))
    x = x * np.uint64(0x94D049BB133111EB)
    return x ^ (x >> np.uint64(31))


_SPACE = np.zeros(256, bool)
_SPACE[[9, 10, 11, 12, 13, 32]] = True


def word_spans(buf: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Start and end of the runs of non-blank bytes."""
    blank = np.empty(len(buf) + 2, bool)
    blank[0] = blank[-1] = True
    blank[1:-1] = _SPACE[buf]
    edge = np.flatnonzero(blank[1:] != blank[:-1])
    return edge[0::2], edge[1::2]


def range_hashes(buf: np.ndarray, start: np.ndarray, end: np.ndarray) -> np.ndarray:
    """One hash for each range of ``buf``; equal bytes give equal hashes wherever they stand."""
    up, down = _powers(len(buf) + 1)
    total = np.zeros(len(buf) + 1, np.uint64)
    np.cumsum((buf.astype(np.uint64) + np.uint64(1)) * up[: len(buf)], out=total[1:])
    return mix64((total[end] - total[start]) * down[start])


def columns_of(df: DataFrame, *names: str) -> DataFrame:
    """Only the named columns, whatever others there are."""
    return df.select(*(F.col(f"`{n}`") for n in names))


def usable_vector(column: str):
    """True for vectors that are neither null, empty nor zero and hold only finite components."""
    v = F.col(column)
    good = v.isNotNull() & (F.size(v) > 0) & F.forall(v, lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & F.exists(v, lambda x: x != 0)
    return F.coalesce(good, F.lit(False))


def shielded(docs: DataFrame, work, own: tuple[str, ...] = ("doc_id", "text", "lang", "source")) -> DataFrame:
    """Apply ``work`` (a filter that keeps columns) with every column but ``own`` under a neutral name, so none can clash."""
    names, seen = [], set()
    for k, c in enumerate(docs.columns):
        names.append(c if c in own and c not in seen else f"extra__{k}")
        seen.add(c)
    return work(docs.toDF(*names)).toDF(*docs.columns)
