"""Written tables in the folder that all machines share: they cut lineage and outlive executors."""

from __future__ import annotations

import tempfile
import uuid

from pyarrow import fs
from pyspark.sql import DataFrame, SparkSession

#: Spark's setting by which a query's shuffle files go when it ends.
FREES = "spark.sql.classic.shuffleDependency.fileCleanup.enabled"
_made: list[str] = []


def shared_dir(spark: SparkSession) -> str:
    """A new folder's URI below the folder that all machines share.

    ``spark.checkpoint.dir`` is read from the session. Where it is unset, a local master gets a temporary
    folder and a cluster the warehouse, which is shared as well.
    """
    base = spark.conf.get("spark.checkpoint.dir", None)
    if not base:
        master = spark.conf.get("spark.master", "")
        if master.startswith("local[") or master == "local":
            base = tempfile.mkdtemp(prefix="heavysets-")
        else:
            base = spark.conf.get("spark.sql.warehouse.dir") + "/_work"
    if "://" not in base and not base.startswith("file:"):
        base = "file://" + base
    return f"{base.rstrip('/')}/{uuid.uuid4().hex}"


def written(df: DataFrame, codec: str = "zstd") -> DataFrame:
    """The rows as a table in the shared folder, read again: cuts lineage, and a lost executor loses nothing.

    The shuffle files of the write are let go once the table stands, as nothing reads them any more; a job of many such
    steps then needs the disk of its largest step, not of all together.
    """
    spark, path = df.sparkSession, shared_dir(df.sparkSession)
    _made.append(path)
    before = spark.conf.get(FREES, None)
    spark.conf.set(FREES, "true")
    try:
        df.write.option("compression", codec).parquet(path)
    finally:
        spark.conf.unset(FREES) if before is None else spark.conf.set(FREES, before)
    out = spark.read.schema(df.schema).parquet(path)
    out.stored = True
    return out


def kept(df: DataFrame) -> DataFrame:
    """``df`` if it is a table that ``written`` returned, else written now."""
    return df if getattr(df, "stored", False) else written(df)


class scratch:  # noqa: N801
    """Deletes, at the end of a block, the tables that ``written`` made in it, but for those named to ``keep``.

    For whoever has a result on disk already: a result that is not written yet still reads those tables.
    """

    def __enter__(self) -> scratch:
        self.since, self.kept = len(_made), set()
        return self

    def keep(self, table: DataFrame) -> DataFrame:
        """A table that ``written`` has just returned."""
        self.kept.add(_made[-1])
        return table

    def __exit__(self, kind, *_) -> None:
        made, _made[self.since :] = _made[self.since :], []
        for path in made if kind is None else []:
            if path not in self.kept:
                system, name = fs.FileSystem.from_uri(path)
                if system.get_file_info(name).type == fs.FileType.Directory:
                    system.delete_dir(name)
