"""Cubes over event streams: windows, watermarks, late rows, sessions, and stores kept up to date."""

from __future__ import annotations

from collections.abc import Iterator, Sequence
from pathlib import PurePosixPath

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.streaming import StreamingQuery

from ..operators.dims import CubeSpec
from ..sources.staging import Staging


def replay(spark: SparkSession, path: str, time: str = "ts", files: int | None = None) -> DataFrame:
    """A stream of the Parquet files at `path` (a folder, or one file) whose time column is a timestamp.

    files: at most so many in one batch, the oldest first.
    """
    schema = spark.read.parquet(path).schema
    where = PurePosixPath(path)
    at = spark.sparkContext._jvm.org.apache.hadoop.fs.Path(path)
    single = at.getFileSystem(spark.sparkContext._jsc.hadoopConfiguration()).getFileStatus(at).isFile()
    folder = path[: -len(where.name) - 1] if single else path
    reader = spark.readStream.schema(schema)
    if files:
        reader = reader.option("maxFilesPerTrigger", files)
    if single:
        reader = reader.option("pathGlobFilter", where.name)
    return reader.parquet(folder).withColumn(time, F.col(time).cast("timestamp"))


def windowed_cube(events: DataFrame, dims: Sequence[str], aggregates: Sequence[Column], length: str, slide: str | None = None, late: str = "1 day", time: str = "ts") -> DataFrame:
    """A cube over `dims` within each window of time; rows later than the watermark are dropped by the engine."""
    window = F.window(time, length, slide) if slide else F.window(time, length)
    made = events.withWatermark(time, late).withColumn("__w", window)
    kept = made.withColumn("__g", F.explode(F.sequence(F.lit(0), F.lit((1 << len(dims)) - 1))))
    n = len(dims)
    free = [F.when(F.col("__g").bitwiseAND(1 << (n - 1 - i)) == 0, F.col(d)).alias(d) for i, d in enumerate(dims)]
    rest = [c for c in events.columns if c not in dims]
    rows = kept.select("__w", F.col("__g").alias("gid"), *free, *[F.col(c) for c in rest])
    out = rows.groupBy("__w", "gid", *dims).agg(*aggregates)
    return out.select(F.col("__w.start").alias("window_start"), "gid", *dims, *[c for c in out.columns if c not in ("__w", "gid", *dims)])


def sessions(events: DataFrame, by: str, gap: str, late: str = "1 day", time: str = "ts") -> DataFrame:
    """Sessions of each key: start, end and events."""
    made = events.withWatermark(time, late).groupBy(F.session_window(time, gap).alias("__s"), F.col(by)).agg(F.count(F.lit(1)).alias("events"))
    return made.select(by, F.col("__s.start").alias("session_start"), F.col("__s.end").alias("session_end"), "events")


def deduplicated(events: DataFrame, keys: Sequence[str], late: str = "1 day", time: str = "ts") -> DataFrame:
    return events.withWatermark(time, late).dropDuplicatesWithinWatermark(list(keys))


def enriched(events: DataFrame, static: DataFrame, on: Sequence[str]) -> DataFrame:
    """A stream with the columns of a static table (read anew by each batch); rows without a match go."""
    return events.join(static, list(on))


def running_totals(events: DataFrame, key: str, value: str) -> DataFrame:
    """(key, n, total) after each batch that had rows of the key: counts and exact sums of hundredths, kept as state.

    A state is two integers for each key, however many rows there were.
    """
    import pandas as pd
    from pyspark.sql.streaming.state import GroupState, GroupStateTimeout

    kind = events.schema[key].dataType.simpleString()

    def update(who: tuple, frames: Iterator[pd.DataFrame], state: GroupState) -> Iterator[pd.DataFrame]:
        n, total = state.get if state.exists else (0, 0)
        for f in frames:
            n, total = n + len(f), total + int(f["__hundredths"].sum())
        state.update((n, total))
        yield pd.DataFrame({key: [who[0]], "n": [n], "total": [total / 100]})

    rows = events.select(key, F.round(F.col(value).cast("double") * 100).cast("long").alias("__hundredths"))
    return rows.groupBy(key).applyInPandasWithState(update, f"`{key}` {kind}, n long, total double", "n long, total long", "update", GroupStateTimeout.NoTimeout)


def drain(stream: DataFrame, mode: str = "complete", staging: Staging | None = None) -> DataFrame:
    """Run a stream over all that is there now, and give back what it wrote.

    Append output is written by the file sink; complete and update output by a batch function, each batch under its
    own number, so that a batch that runs again writes the same place. Complete mode gives the last batch.
    """
    spark = stream.sparkSession
    staging = staging or Staging(spark, "stream")
    if mode == "append":
        query = stream.writeStream.outputMode("append").format("parquet").option("checkpointLocation", f"{staging.path}/checkpoint").trigger(availableNow=True).start(f"{staging.path}/out")
        query.awaitTermination()
        return spark.read.schema(stream.schema).parquet(f"{staging.path}/out")
    batches: list[int] = []

    def put(df: DataFrame, number: int) -> None:
        df.write.mode("overwrite").parquet(f"{staging.path}/batch={number}")
        batches.append(number)

    query: StreamingQuery = stream.writeStream.outputMode(mode).foreachBatch(put).option("checkpointLocation", f"{staging.path}/checkpoint").trigger(availableNow=True).start()
    query.awaitTermination()
    if not batches:
        return spark.createDataFrame([], stream.schema)
    wanted = batches[-1:] if mode == "complete" else sorted(set(batches))
    return spark.read.schema(stream.schema).parquet(*[f"{staging.path}/batch={b}" for b in wanted])


def maintain(facts: DataFrame, spec: CubeSpec, build, staging: Staging | None = None) -> DataFrame:
    """Keep a cube's states up to date from a stream of facts, without windows: each batch's cube is a delta.

    `build(cells)` gives rows (gid, dimensions, states). A batch is stored under its number; the cube is the merge of
    all batches, so late rows count like any others and a batch that runs again replaces itself.
    """
    spark = facts.sparkSession
    staging = staging or Staging(spark, "maintain")

    def put(df: DataFrame, number: int) -> None:
        build(spec.cells(df)).write.mode("overwrite").parquet(f"{staging.path}/deltas/batch={number}")

    facts.writeStream.foreachBatch(put).option("checkpointLocation", f"{staging.path}/checkpoint").trigger(availableNow=True).start().awaitTermination()
    deltas = spark.read.parquet(f"{staging.path}/deltas").drop("batch")
    return deltas.groupBy("gid", *spec.names).agg(*[c for m in spec.measures for c in m.merged()])
