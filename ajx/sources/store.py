"""Intermediate relations, written once to a folder that all executors share and read again.

A stored relation is scanned where a lazy one would be computed again for every use: degree
tables, heavy and light branches and neighbours all start from the same files.  Files are
deleted by `drop_stored` or at the end of the Python process.
"""

from __future__ import annotations

import atexit
import os
import uuid
from concurrent.futures import ThreadPoolExecutor

from pyspark.sql import DataFrame, SparkSession

_KEPT: list[tuple[SparkSession, str]] = []


def shared_folder(spark: SparkSession) -> str:
    """The session's checkpoint folder; a local session without one uses its warehouse."""
    sc = spark.sparkContext
    found = sc._jsc.sc().getCheckpointDir()
    if found.isEmpty():
        folder = spark.conf.get("spark.checkpoint.dir", None) or sc.getConf().get("spark.checkpoint.dir")
        if not folder:
            if not sc.master.startswith("local"):
                raise ValueError("set spark.checkpoint.dir to a folder that the driver and all executors share")
            folder = os.path.join(spark.conf.get("spark.sql.warehouse.dir"), "checkpoints")
        sc.setCheckpointDir(folder)
        found = sc._jsc.sc().getCheckpointDir()
    return found.get()


def shared_path(spark: SparkSession, name: str) -> str:
    """A new folder for rows that something else writes; deleted with what is stored."""
    path = f"{shared_folder(spark)}/rows-{name}"
    _KEPT.append((spark, path))
    return path


def _write(df: DataFrame, path: str) -> DataFrame:
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


def stored(df: DataFrame) -> DataFrame:
    return stored_all({"": df})[""]


def stored_all(rels: dict[str, DataFrame]) -> dict[str, DataFrame]:
    """All relations at once: the jobs run side by side."""
    if not rels:
        return {}
    spark = next(iter(rels.values())).sparkSession
    paths = {n: f"{shared_folder(spark)}/rel-{uuid.uuid4().hex}" for n in rels}
    _KEPT.extend((spark, p) for p in paths.values())
    with ThreadPoolExecutor(len(rels)) as pool:
        done = {n: pool.submit(_write, df, paths[n]) for n, df in rels.items()}
        return {n: f.result() for n, f in done.items()}


def _delete(spark: SparkSession, path: str) -> None:
    where = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    where.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).delete(where, True)


def drop_one(df: DataFrame) -> None:
    """Delete the files of a relation that `stored` gave, once nothing reads it any more."""
    spark, names = df.sparkSession, {f.rsplit("/", 2)[-2] for f in df.inputFiles()}
    for entry in [e for e in _KEPT if e[1].rsplit("/", 1)[-1] in names]:
        _KEPT.remove(entry)
        _delete(spark, entry[1])


def drop_stored() -> None:
    """Delete what is stored; results that still read it must have been consumed."""
    while _KEPT:
        spark, path = _KEPT.pop()
        try:
            _delete(spark, path)
        except Exception:  # the session is gone: nothing can be deleted through it
            continue


atexit.register(drop_stored)
