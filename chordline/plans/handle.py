"""A written index: build, manifest, append, drop, several windows, and the choice between index and scan."""

from __future__ import annotations

from dataclasses import dataclass

from pyspark import StorageLevel
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..operators import index as I
from ..operators import measures as M
from ..operators import search as Q
from ..params import IndexParams

#: Above this share of all positions as candidates a bounded scan reads less.
SCAN_SHARE = 0.3


@dataclass
class IndexHandle:
    """One version of a written index.

    Every change writes new folders and then a new manifest, so a reader, or a
    writer that dies, always finds a whole index; folders that the newest
    manifest does not name are left for `vacuum`.
    """

    spark: SparkSession
    path: str
    params: IndexParams
    n_parts: int
    version: int = 0
    local_dirs: tuple[str, ...] = ()
    global_dir: str = ""
    dropped: tuple[int, ...] = ()

    @property
    def local(self) -> DataFrame:
        # one read of all folders: each holds part_id=N directories, so filters on part_id prune them
        read = [self.spark.read.schema(LOCAL).parquet(f"{self.path}/{d}") for d in self.local_dirs]
        out = read[0]
        for df in read[1:]:
            out = out.unionByName(df)
        return out.where(~F.col("part_id").isin(list(self.dropped))) if self.dropped else out

    @property
    def glob(self) -> DataFrame:
        return self.spark.read.parquet(f"{self.path}/{self.global_dir}")

    def sizes(self, data_bytes: int | None = None) -> dict:
        local = sum(M.stored_bytes(self.spark, f"{self.path}/{d}") for d in self.local_dirs)
        glob = M.stored_bytes(self.spark, f"{self.path}/{self.global_dir}")
        return {"local_bytes": local, "global_bytes": glob} | ({"share": local / data_bytes} if data_bytes else {})

    def describe(self) -> DataFrame:
        return self.local.groupBy("table_id").agg(F.count("*").alias("entries"), F.count_distinct("bucket").alias("buckets")).orderBy("table_id")

    def _next(self, **changes) -> IndexHandle:
        """The next version: its manifest is written last, and this handle moves on to it."""
        for k, v in changes.items():
            setattr(self, k, v)
        self.version += 1
        row = (self.version, self.params.to_json(), self.n_parts, list(self.local_dirs), self.global_dir, list(self.dropped))
        self.spark.createDataFrame([row], MANIFEST).coalesce(1).write.mode("overwrite").json(f"{self.path}/manifest/v{self.version:06d}")
        return self

    def append(self, series: DataFrame) -> IndexHandle:
        """Index new series and merge their keys into the global tier; entries written before are not read."""
        name = f"local-{self.version + 1}"
        keys = _write_tiers(I.build_local(series, self.params, self.n_parts), f"{self.path}/{name}")
        merged = f"global-{self.version + 1}"
        I.merge_global(self.glob, keys).write.mode("overwrite").parquet(f"{self.path}/{merged}")
        return self._next(local_dirs=(*self.local_dirs, name), global_dir=merged)

    def drop_part(self, part_id: int) -> IndexHandle:
        """Forget a part: its keys leave the global tier, its folders go with the next compaction."""
        gone = f"global-{self.version + 1}"
        kept = self.glob.withColumn("parts", F.array_remove("parts", part_id)).where(F.size("parts") > 0)
        kept.write.mode("overwrite").parquet(f"{self.path}/{gone}")
        return self._next(global_dir=gone, dropped=(*self.dropped, part_id))

    def compact(self) -> IndexHandle:
        """Rewrite the local tier with one sorted file per part; the folders read stay until vacuum."""
        name = f"local-{self.version + 1}"
        I.write_local(self.local, f"{self.path}/{name}")
        return self._next(local_dirs=(name,), dropped=())

    def vacuum(self) -> IndexHandle:
        """Delete folders that the newest manifest does not name; readers of older versions must have ended."""
        kept = {*self.local_dirs, self.global_dir, "manifest"}
        path = self.spark._jvm.org.apache.hadoop.fs.Path
        fs = path(self.path).getFileSystem(self.spark._jsc.hadoopConfiguration())
        for status in fs.listStatus(path(self.path)):
            if status.getPath().getName() not in kept:
                fs.delete(status.getPath(), True)
        return self

    def search(self, series: DataFrame, queries: DataFrame, k: int, **options) -> DataFrame:
        return Q.knn(series, self.local, queries, self.params, k, **({"glob": self.glob} | options))

    def choose(self, series: DataFrame, queries: DataFrame) -> str:
        """'index' or 'scan' by the share of positions that the index would verify, estimated from key counts alone."""
        keys = Q.hash_queries(queries, self.params)
        load = self.local.groupBy("table_id", "bucket").agg(F.count("*").alias("n"))
        hits = keys.join(load, ["table_id", "bucket"]).agg(F.sum("n").alias("h")).first()["h"] or 0
        positions = series.agg(F.sum("n").alias("n")).first()["n"] or 1
        return "scan" if hits / max(1, queries.count()) > SCAN_SHARE * positions else "index"


#: Entries as written; declared, since a tier without entries has no file to infer it from.
LOCAL = "series_id string, slot int, chunk_no int, table_id int, bucket long, part_id int"
MANIFEST = "version int, params string, n_parts int, local_dirs array<string>, global_dir string, dropped array<int>"


def _write_tiers(local: DataFrame, path: str) -> DataFrame:
    """Write the entries; their keys come from the same rows, kept while both are written."""
    kept = local.persist(StorageLevel.DISK_ONLY)
    I.write_local(kept, path)
    keys = I.build_global(kept)
    keys.persist(StorageLevel.DISK_ONLY).count()
    kept.unpersist()
    return keys


def build_index(series: DataFrame, params: IndexParams, path: str, n_parts: int = 64) -> IndexHandle:
    """Both tiers from one pass over the series."""
    return build_multi(series, [params], path, n_parts)[0]


def build_multi(series: DataFrame, params: list[IndexParams], path: str, n_parts: int = 64) -> list[IndexHandle]:
    """Indexes of several settings from one pass over the series: entries and keys of all come from the same rows."""
    spark = series.sparkSession
    every = I.build_locals(series, params, n_parts).persist(StorageLevel.DISK_ONLY)
    out = []
    for i, p in enumerate(params):
        own = path if len(params) == 1 else f"{path}/w{p.window}"
        mine = every.where(F.col("index_id") == i).drop("index_id")
        I.write_local(mine, f"{own}/local-1")
        I.build_global(mine).write.mode("overwrite").parquet(f"{own}/global-1")
        out.append(IndexHandle(spark, own, p, n_parts)._next(local_dirs=("local-1",), global_dir="global-1"))
    every.unpersist()
    return out


def load_index(spark: SparkSession, path: str) -> IndexHandle:
    """The newest version whose manifest was written to its end."""
    row = spark.read.schema(MANIFEST).json(f"{path}/manifest/*").orderBy(F.desc("version")).first()
    return IndexHandle(spark, path, IndexParams.from_json(row["params"]), row["n_parts"], row["version"], tuple(row["local_dirs"]), row["global_dir"], tuple(row["dropped"]))


def pick_index(handles: list[IndexHandle], query_len: int) -> IndexHandle:
    """The index of the longest window whose guarantee covers a query of this length."""
    fit = [h for h in handles if 2 * h.params.window - 1 <= query_len]
    if not fit:
        raise ValueError(f"no index covers queries of {query_len} points")
    return max(fit, key=lambda h: h.params.window)
