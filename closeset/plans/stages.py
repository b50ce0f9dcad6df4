"""Cutting lineage between iterations, and choosing how a search runs."""

from __future__ import annotations

import tempfile
import uuid
from contextlib import contextmanager
from dataclasses import dataclass

from pyspark.sql import DataFrame, SparkSession


def stage_dir(spark: SparkSession) -> str:
    """The folder all executors share (spark.checkpoint.dir); a temporary one in local mode where none is set."""
    found = spark.conf.get("spark.checkpoint.dir", None) or spark.sparkContext.getConf().get("spark.checkpoint.dir")
    if not found:
        if not spark.sparkContext.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        held = spark.sparkContext._jsc.sc().getCheckpointDir()
        found = held.get() if held.isDefined() else "file://" + tempfile.mkdtemp(prefix="closeset-")
        spark.sparkContext.setCheckpointDir(found)
    return found.rstrip("/")


def stage_path(spark: SparkSession, name: str) -> str:
    """A new path in the shared folder; all of an application's lie together, for clean()."""
    return f"{stage_dir(spark)}/closeset/{spark.sparkContext.applicationId}/{name}-{uuid.uuid4().hex}"


def _path(spark: SparkSession, path: str):
    found = spark._jvm.org.apache.hadoop.fs.Path(path)
    return found, found.getFileSystem(spark._jsc.hadoopConfiguration())


def exists(spark: SparkSession, path: str) -> bool:
    found, system = _path(spark, path)
    return system.exists(found)


def clean(spark: SparkSession) -> None:
    """Delete every table that this application has cut or indexed; results that read them end with that."""
    found, system = _path(spark, f"{stage_dir(spark)}/closeset/{spark.sparkContext.applicationId}")
    system.delete(found, True)


def cut(df: DataFrame, name: str) -> DataFrame:
    """Write df once into the shared folder and read it back: later stages do not repeat or lose it."""
    path = stage_path(df.sparkSession, name)
    df.write.parquet(path)
    if _PASSING:
        _PASSING[-1].append(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


#: The tables cut inside each open passing(), innermost last.
_PASSING: list[list[str]] = []


@contextmanager
def passing(spark: SparkSession):
    """Tables cut inside are deleted at the end, and shuffles that nothing refers to any more are let go: a search's disk is
    that of its longest step. Gives keep(df, name), a cut() that outlives the block; nothing else may be read after it."""
    kept: list[str] = []
    _PASSING.append([])

    def keep(df: DataFrame, name: str) -> DataFrame:
        out = cut(df, name)
        kept.append(_PASSING[-1].pop())
        return out

    try:
        yield keep
    finally:
        gone = _PASSING.pop()
        if _PASSING:
            _PASSING[-1].extend(kept)
        for x in gone:
            found, system = _path(spark, x)
            system.delete(found, True)
        spark._jvm.System.gc()  # shuffle files go when their plans do


#: Pairs up to which a search in pair order runs on the driver (five numbers each: some tens of megabytes).
LOCAL_PAIRS = 300_000


@dataclass(frozen=True)
class Route:
    """How a ranked search runs: one set-wise job, a loop on the driver, or a loop of batched jobs."""

    mode: str
    reason: str


def route(rank_by: str, n_pairs: int, local_pairs: int = LOCAL_PAIRS, ordered: bool = False) -> Route:
    """ordered asks for answers one by one, which the set-wise form does not give."""
    if rank_by == "star" and not ordered:
        return Route("setwise", "the star order has a set-wise form")
    if n_pairs <= local_pairs:
        return Route("local", f"{n_pairs} pairs fit the driver")
    return Route("batched", f"{n_pairs} pairs stay distributed")


def order_terms(sizes: dict[int, int]) -> list[int]:
    """Positions of keywords by ascending size of their node sets; ties in the given order."""
    return sorted(sizes, key=lambda p: (sizes[p], p))


def covered(r: int, r_max: int, need: int = 1) -> None:
    """Refuse a search that an index of radius r_max cannot answer."""
    if need * r > r_max:
        raise ValueError(f"the index reaches {r_max}, the search needs {need * r}")
