"""Written tables between the passes of a run, in a folder that all executors share."""

from __future__ import annotations

import json
import tempfile
import uuid
from typing import Any

from pyspark.sql import DataFrame, SparkSession


def shared_folder(spark: SparkSession) -> str:
    """The cluster's checkpoint folder, which all executors share; a temporary one only where none is set and all runs on one machine."""
    context = spark.sparkContext
    if context.getCheckpointDir() is None:
        folder = spark.conf.get("spark.checkpoint.dir", None)
        if folder is None and not context.master.startswith("local"):
            raise ValueError("set spark.checkpoint.dir to a folder that all executors share")
        context.setCheckpointDir(folder or tempfile.mkdtemp(prefix="checkpoints-"))
    return spark.conf.get("spark.checkpoint.dir", None) or context.getCheckpointDir()


def _place(spark: SparkSession, path: str) -> tuple[Any, Any]:
    place = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    return place, place.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration())


def remove(spark: SparkSession, path: str) -> None:
    """Delete a folder in whatever store holds it."""
    place, store = _place(spark, path)
    store.delete(place, True)


class Passes:
    """One table a pass, and a state beside it if the folder was named by the user; a later run goes on from the last pass whose state is there."""

    def __init__(self, spark: SparkSession, folder: str | None = None) -> None:
        self.spark, self.named = spark, folder is not None
        self.folder = folder or f"{shared_folder(spark)}/passes-{uuid.uuid4().hex}"

    def keep(self, k: int, df: DataFrame, rows: int = 0) -> DataFrame:
        """df written as pass k, in files of so many rows if asked, and read again, which cuts its past."""
        df.write.mode("overwrite").option("maxRecordsPerFile", rows).parquet(f"{self.folder}/pass-{k:05}")
        return self.read(k, df)

    def keep_each(self, turns: range, df: DataFrame) -> tuple[DataFrame, list[int]]:
        """df, whose column pass is one of the turns, written as a table a pass by one job: the last one read again, and the bytes of each."""
        df.write.mode("overwrite").partitionBy("pass").parquet(self._together(turns))
        sizes = []
        for k in turns:
            place, store = _place(self.spark, f"{self._together(turns)}/pass={k}")
            sizes.append(int(store.getContentSummary(place).getLength()))
        return self.spark.read.schema(df.drop("pass").schema).parquet(f"{self._together(turns)}/pass={turns[-1]}"), sizes

    def drop_each(self, turns: range) -> None:
        remove(self.spark, self._together(turns))

    def _together(self, turns: range) -> str:
        return f"{self.folder}/passes-{turns[0]:05}"

    def read(self, k: int, like: DataFrame) -> DataFrame:
        return self.spark.read.schema(like.schema).parquet(f"{self.folder}/pass-{k:05}")

    def bytes(self, k: int) -> int:
        place, store = _place(self.spark, f"{self.folder}/pass-{k:05}")
        return int(store.getContentSummary(place).getLength())

    def drop(self, k: int) -> None:
        remove(self.spark, f"{self.folder}/pass-{k:05}")

    def save(self, k: int, state: dict) -> None:
        if self.named:
            place, store = _place(self.spark, f"{self.folder}/state-{k:05}.json")
            out = store.create(place, True)
            out.write(bytearray(json.dumps(state).encode()))
            out.close()

    def last(self) -> tuple[int, dict] | None:
        """Number and state of the last whole pass, None in a new folder."""
        place, store = _place(self.spark, self.folder)
        if not self.named or not store.exists(place):
            return None
        names = sorted(f.getPath().getName() for f in store.listStatus(place))
        for name in reversed([n for n in names if n.startswith("state-")]):
            k = int(name[6:11])
            if f"pass-{k:05}" in names:
                return k, json.loads(self.spark.read.text(f"{self.folder}/{name}", wholetext=True).first()[0])
        return None
