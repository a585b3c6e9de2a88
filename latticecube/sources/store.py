"""A cube on storage: cuboids as Parquet partitions by gid, with a manifest; queries are answered from it."""

from __future__ import annotations

import json
from collections.abc import Sequence
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators.dims import CubeSpec
from ..plans import lattice


@dataclass
class CubeStore:
    """Measure states of cuboids under a path, named by gid in the spec's declared order."""

    spark: SparkSession
    path: str
    spec: CubeSpec

    def save(self, states: DataFrame, mode: str = "overwrite") -> None:
        """Write rows (gid declared, dimensions, states), each cuboid once, and the manifest with rows of each.

        Rows of a cuboid are dealt by all of its dimensions: the base to as many tasks as a shuffle has, a cuboid that
        lacks k dimensions to a 2^k-th of them, so that no task has a whole large cuboid and small ones are few files.
        """
        out = states.select("gid", *self.spec.names, *self.spec.states)
        parts = int(self.spark.conf.get("spark.sql.shuffle.partitions"))
        share = F.pmod(F.hash(*self.spec.names), F.greatest(F.lit(1), F.expr(f"shiftright({parts}, CAST(bit_count(gid) AS INT))")))
        out.repartition(parts, F.col("gid"), share).write.mode(mode).option("maxRecordsPerFile", 10_000_000).partitionBy("gid").parquet(f"{self.path}/cuboids")
        rows = {r["gid"]: r["n"] for r in self.spark.read.parquet(f"{self.path}/cuboids").groupBy("gid").agg(F.count(F.lit(1)).alias("n")).collect()}
        text = json.dumps({"dims": self.spec.names, "states": self.spec.states, "rows": {str(k): v for k, v in sorted(rows.items())}})
        self.spark.createDataFrame([(text,)], "manifest string").coalesce(1).write.mode("overwrite").text(f"{self.path}/manifest")

    def manifest(self) -> dict:
        return json.loads(self.spark.read.text(f"{self.path}/manifest").first()[0])

    def states(self, gids: Sequence[int] | None = None) -> DataFrame:
        """Stored rows; a choice of gids prunes directories."""
        df = self.spark.read.parquet(f"{self.path}/cuboids")
        return df if gids is None else df.where(F.col("gid").isin(list(gids)))

    def load(self, gids: Sequence[int] | None = None) -> DataFrame:
        return self.spec.finish(self.states(gids))

    def route(self, group_by: Sequence[str], where_dims: Sequence[str] = ()) -> int:
        """The stored cuboid with fewest rows that has all dimensions of a query."""
        n, need = len(self.spec.names), {*group_by, *where_dims}
        rows = {int(k): v for k, v in self.manifest()["rows"].items()}
        good = [g for g in rows if need <= {self.spec.names[i] for i in lattice.kept(g, n)}]
        if not good:
            raise LookupError(f"no stored cuboid has {sorted(need)}")
        return min(good, key=lambda g: (rows[g], g))

    def answer(self, group_by: Sequence[str], where: Column | None = None, where_dims: Sequence[str] = (), having: Column | None = None, order: Sequence[Column] | None = None, limit: int | None = None) -> DataFrame:
        """A group-by with filters on dimensions, from the smallest cuboid that covers it."""
        df = self.states([self.route(group_by, where_dims)])
        df = df if where is None else df.where(where)
        df = df.groupBy(*group_by).agg(*[c for m in self.spec.measures for c in m.merged()]).select(*group_by, *[m.value() for m in self.spec.measures])
        df = df if having is None else df.where(having)
        df = df if order is None else df.orderBy(*order)
        return df if limit is None else df.limit(limit)

    def merge(self, delta: DataFrame, to: str) -> CubeStore:
        """A new store with the states of a delta cube merged in; the old one stays as it is."""
        both = self.states().select("gid", *self.spec.names, *self.spec.states).unionByName(delta.select("gid", *self.spec.names, *self.spec.states))
        made = CubeStore(self.spark, to, self.spec)
        made.save(both.groupBy("gid", *self.spec.names).agg(*[c for m in self.spec.measures for c in m.merged()]))
        return made

    def views(self, prefix: str = "cuboid") -> dict[int, str]:
        """A temporary view for each stored cuboid, named by its dimensions; gives the names by gid."""
        names = {}
        for g in sorted(int(k) for k in self.manifest()["rows"]):
            have = [self.spec.names[i] for i in lattice.kept(g, len(self.spec.names))]
            names[g] = "_".join([prefix, *(have or ["all"])])
            self.load([g]).select(*have, *[m.name for m in self.spec.measures]).createOrReplaceTempView(names[g])
        return names

    def export(self, path: str, kind: str = "csv", gids: Sequence[int] | None = None) -> None:
        writer = self.load(gids).write.mode("overwrite")
        (writer.option("header", True) if kind == "csv" else writer).format(kind).save(path)
