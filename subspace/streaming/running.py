"""The operator on streams (O-36 to O-38): windowed levels with watermarks, and a stored level kept up to date by batches."""

from __future__ import annotations

import json
from collections.abc import Callable, Sequence

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from subspace.functions.combinat import combination_range
from subspace.plans.spec import SpecError, make_spec


def stream_events(spark: SparkSession, path: str, schema, *, files_per_batch: int = 1) -> DataFrame:
    """O-36: a folder of Parquet files as a stream."""
    return spark.readStream.schema(schema).option("maxFilesPerTrigger", files_per_batch).parquet(path)


def tagged_rows(df: DataFrame, cols: Sequence[str], k: int, keep: Sequence[str | Column] = ()) -> DataFrame:
    """Every row once for each combination: ``combo_id, key`` (values as text). Works on streams as on tables."""
    spec = make_spec(df, cols, k)
    combos = list(combination_range(spec.n, k, 0, spec.size))
    entries = F.array(*[F.struct(F.lit(i).cast("long").alias("combo_id"), F.array(*[F.col(cols[p]).cast("string") for p in c]).alias("key")) for i, c in enumerate(combos)])
    return df.select(*keep, F.explode(entries).alias("_e")).select(*[c for c in df.select(*keep).columns], "_e.combo_id", "_e.key")


def windowed_groups(events: DataFrame, cols: Sequence[str], k: int, *, time: str, length: str, slide: str | None = None, session_gap: str | None = None, late: str | None = None) -> DataFrame:
    """O-37: counts of a level in tumbling, sliding or session windows: ``start, end, combo_id, key, cnt``.

    ``late``: how long after the newest event a row still counts; older rows are dropped by the watermark. State is that of the open
    windows only."""
    if session_gap and slide:
        raise SpecError("a session window doesn't slide")
    source = events.withWatermark(time, late) if late else events
    rows = tagged_rows(source, cols, k, keep=[time])
    window = F.session_window(time, session_gap) if session_gap else F.window(time, length, slide)
    counted = rows.groupBy(window.alias("w"), "combo_id", "key").agg(F.count("*").alias("cnt"))
    return counted.select(F.col("w.start").alias("start"), F.col("w.end").alias("end"), "combo_id", "key", "cnt")


class RunningLevel:
    """O-38: a level in a folder that micro-batches are merged into.

    Each batch's partial counts go to a folder named by the batch; a batch that is run again overwrites its own
    folder, or does nothing if it is folded already, so merging is idempotent. ``compact`` folds batches into one table.
    Which table counts is said by a marker, an empty file whose name has the last folded batch; it is put after the table is whole
    and before anything is deleted, so a crash at any point loses and doubles nothing."""

    def __init__(self, spark: SparkSession, path: str, cols: Sequence[str], k: int):
        self.spark, self.path, self.cols, self.k = spark, path, list(cols), k

    def _path(self, name: str):
        return self.spark._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}")

    def _files(self):
        return self._path("").getFileSystem(self.spark._jsc.hadoopConfiguration())

    def _numbers(self, folder: str, prefix: str) -> list[int]:
        """Ascending numbers of the entries ``<prefix><number>`` of a folder."""
        files, path = self._files(), self._path(folder)
        names = [s.getPath().getName() for s in files.listStatus(path)] if files.exists(path) else []
        return sorted(int(n.removeprefix(prefix)) for n in names if n.startswith(prefix) and n.removeprefix(prefix).isdigit())

    def folded_upto(self) -> int:
        """The last batch that is in the folded table; -1 if there is none."""
        return max(self._numbers("markers", "upto-"), default=-1)

    def batch_writer(self) -> Callable[[DataFrame, int], None]:
        """For ``writeStream.foreachBatch``."""

        def write(batch: DataFrame, number: int) -> None:
            if number > self.folded_upto():
                counted = tagged_rows(batch, self.cols, self.k).groupBy("combo_id", "key").agg(F.count("*").alias("cnt"))
                counted.write.mode("overwrite").parquet(f"{self.path}/batches/batch={number}")

        return write

    def _rows(self, upto: int | None = None) -> DataFrame:
        """Partial counts of the folded table and of the batches after it."""
        folded = self.folded_upto()
        paths = [f"{self.path}/folded/upto-{folded}"] if folded >= 0 else []
        paths += [f"{self.path}/batches/batch={n}" for n in self._numbers("batches", "batch=") if n > folded and (upto is None or n <= upto)]
        schema = "combo_id long, key array<string>, cnt long"
        return self.spark.read.schema(schema).parquet(*paths) if paths else self.spark.createDataFrame([], schema)

    def read(self) -> DataFrame:
        """The level so far: ``combo_id, key, cnt``."""
        return self._rows().groupBy("combo_id", "key").agg(F.sum("cnt").alias("cnt"))

    def compact(self, upto: int) -> None:
        """Fold all batches up to a finished one."""
        if upto > self.folded_upto():
            folded = self._rows(upto).groupBy("combo_id", "key").agg(F.sum("cnt").alias("cnt"))
            folded.write.mode("overwrite").parquet(f"{self.path}/folded/upto-{upto}")
            self._files().create(self._path(f"markers/upto-{upto}"), True).close()
        self.clean()

    def clean(self) -> None:
        """Delete what no longer counts; also finishes a ``compact`` that was cut off."""
        files, last = self._files(), self.folded_upto()
        for folder, prefix, gone in (("batches", "batch=", lambda n: n <= last), ("folded", "upto-", lambda n: n < last), ("markers", "upto-", lambda n: n < last)):
            for number in self._numbers(folder, prefix):
                if gone(number):
                    files.delete(self._path(f"{folder}/{prefix}{number}"), True)

    def describe(self) -> str:
        return json.dumps({"path": self.path, "cols": self.cols, "k": self.k, "folded_upto": self.folded_upto()})
