"""Tables in shared storage: lineage cuts within a job, synopses between jobs."""

from __future__ import annotations

import json
import tempfile

from pyspark.sql import DataFrame, SparkSession

_MEMO: dict = {}


def shared_folder(spark: SparkSession) -> str:
    """The checkpoint folder that the session names; one of our own only for a local session without any."""
    sc = spark.sparkContext
    here = sc._jsc.sc().getCheckpointDir()
    if here.isDefined():
        return here.get()
    folder = spark.conf.get("spark.checkpoint.dir", None)
    if not folder:
        if not sc.master.startswith("local[") and sc.master != "local":
            raise RuntimeError("set spark.checkpoint.dir to a folder that all executors share")
        folder = tempfile.mkdtemp(prefix="matchcast-")
    sc.setCheckpointDir(folder)
    return sc._jsc.sc().getCheckpointDir().get()


def cut(df: DataFrame) -> DataFrame:
    """The same rows, computed once into the shared folder."""
    shared_folder(df.sparkSession)
    return df.checkpoint(eager=True)


#: Rows up to which a side of a join is sent to all workers.
BROADCAST_ROWS = 1_000_000


def if_small(df: DataFrame, rows: int | None = None, limit: int = BROADCAST_ROWS) -> DataFrame:
    """With a hint to broadcast where the table has few rows; the join is shuffled otherwise. ``rows`` if they are known."""
    from pyspark.sql import functions as F

    if rows is None:
        rows = df.limit(limit + 1).count()
    return F.broadcast(df) if rows <= limit else df


def once(spark: SparkSession, key: tuple, make) -> DataFrame:
    """A table that several synopses read, made once a session and kept in the shared folder."""
    full = (spark.sparkContext.applicationId, *key)
    if full not in _MEMO:
        _MEMO[full] = cut(make())
    return _MEMO[full]


def save(path: str, header: dict, **frames: DataFrame) -> None:
    """A synopsis: its tables as Parquet, then the header, without which a folder does not count as written."""
    spark = next(iter(frames.values())).sparkSession
    for name, frame in frames.items():
        frame.write.mode("overwrite").parquet(f"{path}/{name}")
    text = json.dumps(header | {"frames": sorted(frames)})
    spark.createDataFrame([(text,)], "header string").write.mode("overwrite").parquet(f"{path}/header")


def load_saved(spark: SparkSession, path: str) -> tuple[dict, dict[str, DataFrame]]:
    header = json.loads(spark.read.parquet(f"{path}/header").first().header)
    return header, {name: spark.read.parquet(f"{path}/{name}") for name in header.pop("frames")}
