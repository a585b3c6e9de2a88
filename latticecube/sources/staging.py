"""Tables written to the shared folder, to cut lineage and to hold what a build puts aside."""

from __future__ import annotations

import atexit
import shutil
import tempfile
import uuid

from pyspark.sql import DataFrame, SparkSession

#: Most partitions that a shuffle is dealt to by measured bytes.
MOST_PARTITIONS = 100_000

_LOCAL: list[str] = []
_OPEN: dict[str, list[Staging]] = {}


@atexit.register
def _drop_local() -> None:
    for d in _LOCAL:
        shutil.rmtree(d, ignore_errors=True)


def shared_dir(spark: SparkSession) -> str:
    """The folder that driver and executors share: spark.checkpoint.dir of the session.

    Where none is set, a temporary folder serves if driver and executors are one process; on a cluster executors could
    not see it, so that is an error.
    """
    named = spark.conf.get("spark.checkpoint.dir", None)
    if named:
        return named.rstrip("/")
    now = spark.sparkContext._jsc.sc().getCheckpointDir()
    if now.isDefined():
        return now.get().rstrip("/")
    master = spark.sparkContext.master
    if not (master == "local" or master.startswith("local[")):
        raise RuntimeError("spark.checkpoint.dir must name a folder that all executors share")
    own = tempfile.mkdtemp(prefix="lattice_staging_")
    _LOCAL.append(own)
    spark.sparkContext.setCheckpointDir(f"file://{own}")
    return f"file://{own}"


class Staging:
    """Named tables of one build.

    Written with Spark's commit protocol, they survive the loss of executors. They stay until `drop()` or `release()`,
    since results that read them are lazy.
    """

    def __init__(self, spark: SparkSession, label: str, root: str | None = None):
        self.spark, self.path = spark, f"{root or shared_dir(spark)}/{label}-{uuid.uuid4().hex}"
        _OPEN.setdefault(spark.sparkContext.applicationId, []).append(self)

    def put(self, df: DataFrame, name: str, codec: str | None = None, by: str | None = None) -> DataFrame:
        """Write `df` (in a folder for each value of the column `by`), and return the written rows."""
        writer = df.write.mode("overwrite")
        writer = writer.option("compression", codec) if codec else writer
        (writer.partitionBy(by) if by else writer).parquet(f"{self.path}/{name}")
        return self.read(name, df)

    def read(self, name: str, like: DataFrame) -> DataFrame:
        """A written table again, with the schema of `like`."""
        return self.spark.read.schema(like.schema).parquet(f"{self.path}/{name}")

    def size(self, name: str = "") -> int:
        """Bytes on disk."""
        path = self._path(name)
        return path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).getContentSummary(path).getLength()

    def partitions(self, name: str, each: int = 32 << 20) -> int:
        """Shuffle partitions for a written table: `each` bytes of it for one, as many as the session says at least."""
        least = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        return max(least, min(MOST_PARTITIONS, -(-self.size(name) // each)))

    def drop(self, name: str = "") -> None:
        path = self._path(name)
        path.getFileSystem(self.spark.sparkContext._jsc.hadoopConfiguration()).delete(path, True)

    def _path(self, name: str):  # noqa: ANN202
        return self.spark.sparkContext._jvm.org.apache.hadoop.fs.Path(f"{self.path}/{name}" if name else self.path)


def opened(spark: SparkSession) -> list[Staging]:
    """Those of this session that `release` would drop, in the order of their making."""
    return _OPEN.setdefault(spark.sparkContext.applicationId, [])


def release(spark: SparkSession) -> None:
    """Drop what all builds of this session have staged; DataFrames over it can't be read any more."""
    for s in _OPEN.pop(spark.sparkContext.applicationId, []):
        s.drop()
